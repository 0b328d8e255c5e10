"""Classifiers: support vectors on a precomputed kernel, on representations, and weighted votes of elastic neighbours."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import elastic, spectral
from .pairs import accuracy, ed, measure

#: The kernel SVM needs the train rows' Gram matrix.
MOST_TRAIN = 2000

#: The grid of C, as exponents of two from -10 to 20 in steps of .11; ``coarse`` takes every 27th.
C_EXPONENTS = (-10.0, 20.0, 0.11)


def c_grid(coarse: bool = True) -> np.ndarray:
    lo, hi, step = C_EXPONENTS
    e = np.arange(lo, hi + 1e-9, step)
    return 2.0 ** (e[::27] if coarse else e)


def svm_dual(k: np.ndarray, y: np.ndarray, c: float, sweeps: int = 60, tol: float = 1e-3) -> np.ndarray:
    """Dual coefficients (signed by y) of a soft-margin SVM by coordinate ascent; the bias is a constant added to the kernel."""
    k = k + 1.0
    a, grad = np.zeros(len(y)), -np.ones(len(y))
    q = k * np.outer(y, y)
    diag = np.maximum(np.diag(q), 1e-12)
    for _ in range(sweeps):
        worst = 0.0
        for i in range(len(y)):
            new = min(max(a[i] - grad[i] / diag[i], 0.0), c)
            step = new - a[i]
            if step:
                grad += step * q[:, i]
                a[i] = new
                worst = max(worst, abs(step) * diag[i])
        if worst < tol:
            break
    return a * y


def one_vs_one(k: np.ndarray, labels: np.ndarray, kt: np.ndarray, c: float) -> np.ndarray:
    """Predictions for rows of kt (test by train): a vote of all pairs of classes, ties to the smaller class."""
    classes = np.unique(labels)
    votes = np.zeros((len(kt), len(classes)))
    for i in range(len(classes)):
        for j in range(i + 1, len(classes)):
            at = np.flatnonzero((labels == classes[i]) | (labels == classes[j]))
            y = np.where(labels[at] == classes[i], 1.0, -1.0)
            score = (kt[:, at] + 1.0) @ svm_dual(k[np.ix_(at, at)], y, c)
            votes[:, i] += score >= 0
            votes[:, j] += score < 0
    return classes[votes.argmax(1)]


def kernel_svm(k: np.ndarray, labels: np.ndarray, kt: np.ndarray, grid=None, folds: int = 3) -> tuple[np.ndarray, float]:
    """(predictions, C): C by stratified folds on the train rows."""
    if len(k) > MOST_TRAIN:
        raise ValueError(f"a kernel SVM takes at most {MOST_TRAIN} train series; use rep_svm")
    grid = c_grid() if grid is None else np.asarray(grid, float)
    fold = np.zeros(len(labels), int)
    for c in np.unique(labels):
        at = np.flatnonzero(labels == c)
        fold[at] = np.arange(len(at)) % folds
    best = []
    for c in grid if len(grid) > 1 else []:
        hits = sum((one_vs_one(k[np.ix_(fold != f, fold != f)], labels[fold != f], k[np.ix_(fold == f, fold != f)], c) == labels[fold == f]).sum() for f in range(folds))
        best.append(hits)
    c = float(grid[int(np.argmax(best))]) if best else float(grid[0])
    return one_vs_one(k, labels, kt, c), c


def rep_svm(train: DataFrame, test: DataFrame, c: float = 1.0, max_iter: int = 50) -> DataFrame:
    """(series_id, label, pred) of the test rows by linear SVMs on z, one class against the rest. Any number of rows."""
    from pyspark.ml.classification import LinearSVC, OneVsRest
    from pyspark.ml.functions import array_to_vector

    ready = lambda d: d.select("series_id", F.col("label").cast("double").alias("label"), array_to_vector("z").alias("features"))
    tr = ready(train)
    n = tr.count()
    base = LinearSVC(regParam=1.0 / (n * c), maxIter=max_iter, standardization=False)
    model = OneVsRest(classifier=base).fit(tr)
    out = model.transform(ready(test))
    return out.select("series_id", F.col("label").cast("int").alias("label"), F.col("prediction").cast("int").alias("pred"))


def tuned_rep_svm(train: DataFrame, test: DataFrame, grid=(0.1, 1.0, 10.0), **params) -> tuple[DataFrame, float]:
    """rep_svm() with C by a held-out third of the train rows."""
    inner, held = train.where("series_id % 3 <> 0"), train.where("series_id % 3 = 0")
    score = [accuracy(rep_svm(inner, held, c, **params)).first()["accuracy"] or 0.0 for c in grid]
    c = float(grid[int(np.argmax(score))])
    return rep_svm(train, test, c, **params), c


def linear_svm_block(z: np.ndarray, labels: np.ndarray, zt: np.ndarray, grid=(1.0, 32.0)) -> np.ndarray:
    """The linear SVM on bounded blocks, through the same dual solver."""
    return kernel_svm(z @ z.T, labels, zt @ z.T, grid)[0]


#: The members of the elastic ensemble. Windows and other options are set by leave-one-out on the train rows where there is a choice.
ENSEMBLE = {
    "ed": [{}], "dtw": [{}], "cdtw": [{"window": w} for w in (0.02, 0.05, 0.1)], "ddtw": [{}], "cddtw": [{"window": w} for w in (0.02, 0.05, 0.1)],
    "wdtw": [{"steepness": s} for s in (0.05, 0.2)], "wddtw": [{"steepness": s} for s in (0.05, 0.2)], "lcss": [{"epsilon": e} for e in (0.2, 0.5)],
    "msm": [{"cost": c} for c in (0.1, 1.0)], "twe": [{"stiffness": 0.001}], "erp": [{"gap": 0.0}],
}


def member(name: str, **p):
    if name == "ed":
        return ed
    if name in ("cdtw", "cddtw"):
        return lambda a, b: elastic.all_pairs(elastic.dtw if name == "cdtw" else elastic.ddtw, a, b, **p)
    return measure(name, **p)


def ensemble_votes(x: np.ndarray, labels: np.ndarray, xt: np.ndarray, members=ENSEMBLE) -> tuple[np.ndarray, dict[str, float]]:
    """(predictions, train accuracy by member): 1-NN members vote with their leave-one-out accuracy."""
    classes = np.unique(labels)
    votes, weight = np.zeros((len(xt), len(classes))), {}
    for name, options in members.items():
        best = (-1.0, None)
        for p in options:
            d = member(name, **p)(x, x)
            np.fill_diagonal(d, np.inf)
            acc = float((labels[d.argmin(1)] == labels).mean())
            if acc > best[0]:
                best = (acc, p)
        pred = labels[member(name, **best[1])(xt, x).argmin(1)]
        weight[name] = best[0]
        votes += best[0] * (pred[:, None] == classes[None, :])
    return classes[votes.argmax(1)], weight


def transforms(x: np.ndarray) -> dict[str, np.ndarray]:
    """Autocorrelation, power spectrum and slopes: three other views of the rows."""
    s = spectral.spectra(x)
    acf = np.fft.irfft(np.abs(s.f) ** 2, s.length)[:, 1 : x.shape[1]]
    return {"acf": spectral.znorm(acf), "power": spectral.znorm(np.abs(np.fft.rfft(x))[:, 1:]), "slope": spectral.znorm(elastic.derivative(x))}


def _simple(x: np.ndarray, y: np.ndarray, xt: np.ndarray) -> list[np.ndarray]:
    """Eight plain classifiers on vectors, each as predictions for xt."""
    classes = np.unique(y)
    d = ed(xt, x)
    order = d.argsort(1, kind="stable")
    vote = lambda k: classes[np.stack([(y[order[:, :k]] == c).sum(1) for c in classes], 1).argmax(1)]
    mean = np.array([x[y == c].mean(0) for c in classes])
    sd = np.array([x[y == c].std(0) + 1e-3 for c in classes])
    logp = np.stack([-(((xt - m) / s) ** 2).sum(1) / 2 - np.log(s).sum() for m, s in zip(mean, sd, strict=True)], 1)
    ridge = lambda a: classes[(xt @ np.linalg.solve(x.T @ x + a * np.eye(x.shape[1]), x.T @ (y[:, None] == classes[None]))).argmax(1)]
    cos = (xt @ x.T) / (np.linalg.norm(xt, axis=1)[:, None] * np.linalg.norm(x, axis=1)[None] + 1e-12)
    man = classes[ed(xt, mean).argmin(1)]
    return [vote(1), vote(3), vote(5), man, classes[logp.argmax(1)], ridge(1.0), ridge(100.0), y[cos.argmax(1)]]


def collective_votes(x: np.ndarray, labels: np.ndarray, xt: np.ndarray, members=ENSEMBLE) -> np.ndarray:
    """The ensemble over all views: 11 elastic members and 8 plain classifiers on each of three transforms (35).

    The plain classifiers are our choice of eight; each votes with its accuracy on a held-out third of the train rows.
    """
    classes = np.unique(labels)
    pred, weight = ensemble_votes(x, labels, xt, members)
    votes = sum(weight.values()) * (pred[:, None] == classes[None, :]).astype(float)
    hold = np.arange(len(x)) % 3 == 0
    tv, tt = transforms(x), transforms(xt)
    for name, v in tv.items():
        inner = _simple(v[~hold], labels[~hold], v[hold])
        for p, q in zip(_simple(v, labels, tt[name]), inner, strict=True):
            votes += (q == labels[hold]).mean() * (p[:, None] == classes[None, :])
    return classes[votes.argmax(1)]
