"""Learnt representations that ours is compared with: sparse shift-invariant coding, similarity factorisation, random warping series, a small convolutional encoder."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import elastic
from ..session import stored
from .blocks import SAMPLE_ROWS, map_rows, matrix, sample


def random_series(r: int, longest: int, sigma: float = 1.0, seed: int = 0) -> list[np.ndarray]:
    """R series of uniform random length with Gaussian entries."""
    rng = np.random.default_rng([seed, r, longest])
    return [rng.standard_normal(int(n)) * sigma for n in rng.integers(1, longest + 1, r)]


def rws_block(x: np.ndarray, series: list[np.ndarray]) -> np.ndarray:
    """Warping distances to the random series, over the root of their number."""
    out = [elastic.dtw(x, np.broadcast_to(w, (len(x), len(w)))) for w in series]
    return np.stack(out, axis=1) / np.sqrt(len(series))


def rws(x: DataFrame, r: int = 32, longest: int = 10, sigma: float = 1.0, seed: int = 0) -> DataFrame:
    """(series_id, z): linear in the rows; the series are broadcast with the closure."""
    series = random_series(r, longest, sigma, seed)
    return map_rows(x, lambda v: {"z": rws_block(v, series)}, {"z": "array<double>"}, rows=1024)


def sidl_code(x: np.ndarray, atoms: np.ndarray, lam: float, sweeps: int = 3) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(coefficients, offsets, residual): soft-threshold steps, each atom at its best offset in the residual."""
    n, m = x.shape
    a, q = atoms.shape
    coef, off, rest = np.zeros((n, a)), np.zeros((n, a), int), x.copy()
    for _ in range(sweeps):
        for j in range(a):
            at = off[:, j][:, None] + np.arange(q)[None]
            np.put_along_axis(rest, at, np.take_along_axis(rest, at, 1) + coef[:, j][:, None] * atoms[j], 1)
            score = np.lib.stride_tricks.sliding_window_view(rest, q, axis=1) @ atoms[j]
            best = np.abs(score).argmax(1)
            s = score[np.arange(n), best]
            coef[:, j], off[:, j] = np.sign(s) * np.maximum(np.abs(s) - lam, 0), best
            at = best[:, None] + np.arange(q)[None]
            np.put_along_axis(rest, at, np.take_along_axis(rest, at, 1) - coef[:, j][:, None] * atoms[j], 1)
    return coef, off, rest


def sidl_fit(x: np.ndarray, a: int = 20, q: int | None = None, lam: float = 0.1, rounds: int = 10, seed: int = 0) -> np.ndarray:
    """Atoms in the unit ball, from alternate coding and averaging."""
    rng = np.random.default_rng(seed)
    q = q or max(2, x.shape[1] // 3)
    rows, at = rng.integers(len(x), size=a), rng.integers(x.shape[1] - q + 1, size=a)
    atoms = np.array([x[r, s : s + q] for r, s in zip(rows, at, strict=True)]) + 1e-3 * rng.standard_normal((a, q))
    atoms /= np.linalg.norm(atoms, axis=1, keepdims=True)
    for _ in range(rounds):
        coef, off, rest = sidl_code(x, atoms, lam)
        for j in range(a):
            use = np.flatnonzero(coef[:, j])
            if not len(use):
                continue
            at = off[use, j][:, None] + np.arange(q)[None]
            target = np.take_along_axis(rest[use], at, 1) + coef[use, j][:, None] * atoms[j]
            new = (coef[use, j][:, None] * target).sum(0) / (coef[use, j] ** 2).sum()
            atoms[j] = new / max(1.0, np.linalg.norm(new))
    return atoms


def sidl(x: DataFrame, a: int = 20, q: int | None = None, lam: float = 0.1, rows: int = SAMPLE_ROWS, seed: int = 0) -> DataFrame:
    """(series_id, z): coefficients of all rows under atoms learnt from a bounded sample."""
    atoms = sidl_fit(sample(x, rows)[1], a, q, lam, seed=seed)
    return map_rows(x, lambda v: {"z": sidl_code(v, atoms, lam)[0]}, {"z": "array<double>"}, rows=1024)


def spiral_fit(x: np.ndarray, k: int = 20, pairs_per_row: int | None = None, rounds: int = 15, seed: int = 0, window: float | None = 0.1) -> np.ndarray:
    """Rows z whose products fit (|x|² + |y|² - DTW²) / 2 on O(n log n) sampled pairs, by exact coordinate descent (a cubic a coordinate)."""
    rng = np.random.default_rng(seed)
    n = len(x)
    per = pairs_per_row or max(4, int(4 * np.log2(max(2, n))))
    i = np.repeat(np.arange(n), per)
    j = rng.integers(n, size=len(i))
    i, j = np.append(i, np.arange(n)), np.append(j, np.arange(n))
    sq = (x * x).sum(1)
    d2 = np.concatenate([elastic.dtw(x[i[s : s + 8192]], x[j[s : s + 8192]], window) ** 2 for s in range(0, len(i), 8192)])
    s = (sq[i] + sq[j] - d2) / 2
    z = rng.standard_normal((n, k)) * np.sqrt(np.abs(s).mean() / k)
    ii, jj, ss = np.concatenate([i, j]), np.concatenate([j, i]), np.concatenate([s, s])
    order = np.argsort(ii, kind="stable")
    ii, jj, ss = ii[order], jj[order], ss[order]
    cut = np.searchsorted(ii, np.arange(n + 1))
    for _ in range(rounds):
        for r in range(n):
            at = np.arange(cut[r], cut[r + 1])
            other = at[jj[at] != r]
            zo = z[jj[other]]
            g, h, v = zo.T @ zo, zo.T @ ss[other], z[r].copy()
            for c in range(k):
                own = sq[r] - (v @ v - v[c] ** 2)  # what the row's own product still lacks
                rest = h[c] - (g[c] @ v - g[c, c] * v[c])
                v[c] = _least(g[c, c] - 2 * own, rest, own)
            z[r] = v
    return z


def _least(linear: float, rest: float, own: float) -> float:
    """The real root of 2t³ + linear t - rest that makes (own - t²)² + (linear + 2 own) t² - 2 rest t least."""
    p, q = linear / 2, -rest / 2
    disc = (q / 2) ** 2 + (p / 3) ** 3
    if disc >= 0:
        s = np.sqrt(disc)
        return float(np.cbrt(-q / 2 + s) + np.cbrt(-q / 2 - s))
    angle = np.arccos(np.clip(3 * q / (2 * p) * np.sqrt(-3 / p), -1, 1)) / 3
    roots = 2 * np.sqrt(-p / 3) * np.cos(angle - 2 * np.pi * np.arange(3) / 3)
    cost = (own - roots**2) ** 2 + (linear + 2 * own) * roots**2 - 2 * rest * roots
    return float(roots[cost.argmin()])


def spiral(x: DataFrame, k: int = 20, rows: int = 2000, near: int = 64, seed: int = 0) -> DataFrame:
    """(series_id, z): the factorisation of a bounded sample; other rows by least squares against the ``near`` sampled rows nearest to each by DTW."""
    ids, block = sample(x, rows)
    z = spiral_fit(block, k, seed=seed)
    fitted = x.sparkSession.createDataFrame([(int(i), [float(v) for v in r]) for i, r in zip(ids, z, strict=True)], "series_id long, z array<double>")
    shared = x.sparkSession.sparkContext.broadcast((block, z, (block**2).sum(1)))

    def run(v: np.ndarray) -> dict:
        anchors, za, sq = shared.value
        d2 = elastic.all_pairs(elastic.dtw, v, anchors, window=0.1) ** 2
        at = np.argsort(d2, axis=1, kind="stable")[:, :near]
        s = ((v * v).sum(1)[:, None] + sq[at] - np.take_along_axis(d2, at, 1)) / 2
        return {"z": (np.linalg.pinv(za[at], rcond=1e-6) @ s[:, :, None])[:, :, 0]}

    others = x.select("series_id", "values").join(F.broadcast(fitted.select("series_id")), "series_id", "left_anti")
    return fitted.unionAll(map_rows(others, run, {"z": "array<double>"}, rows=64))


class ConvEncoder:
    """Convolution, ReLU, pooling by attention (or by the mean) and a softmax layer, trained by full-batch steps. z is the pooled layer.

    A small numpy stand-in for deep encoders: one convolutional layer, as no deep-learning library is at hand.
    """

    def __init__(self, width: int = 20, taps: int = 7, attention: bool = True, epochs: int = 120, rate: float = 0.05, seed: int = 0):
        self.width, self.taps, self.attention, self.epochs, self.rate, self.seed = width, taps, attention, epochs, rate, seed

    def _windows(self, x: np.ndarray) -> np.ndarray:
        return np.lib.stride_tricks.sliding_window_view(np.pad(x, ((0, 0), (self.taps // 2, self.taps // 2))), self.taps, axis=1)

    def _forward(self, x: np.ndarray):
        w = self._windows(x)
        h = np.maximum(w @ self.conv + self.bias, 0)
        a = h @ self.att if self.attention else np.zeros(h.shape[:2])
        a = np.exp(a - a.max(1, keepdims=True))
        a /= a.sum(1, keepdims=True)
        return w, h, a, (a[:, :, None] * h).sum(1)

    def _start(self, classes: np.ndarray) -> None:
        rng = np.random.default_rng(self.seed)
        self.classes = classes
        self.conv, self.bias = rng.standard_normal((self.taps, self.width)) / np.sqrt(self.taps), np.zeros(self.width)
        self.att, self.out, self.off = np.zeros(self.width), rng.standard_normal((self.width, len(self.classes))) * 0.1, np.zeros(len(self.classes))

    def _gradients(self, x: np.ndarray, labels: np.ndarray, total: int) -> dict[str, np.ndarray]:
        """What a block adds to the gradients of the mean loss over ``total`` rows."""
        y = (labels[:, None] == self.classes[None]).astype(float)
        w, h, a, z = self._forward(x)
        p = z @ self.out + self.off
        p = np.exp(p - p.max(1, keepdims=True))
        p /= p.sum(1, keepdims=True)
        dp = (p - y) / total
        dz = dp @ self.out.T
        dh = a[:, :, None] * dz[:, None, :]
        grads = {"out": z.T @ dp, "off": dp.sum(0), "att": np.zeros(self.width)}
        if self.attention:
            da = (h * dz[:, None, :]).sum(2)
            ds = a * (da - (a * da).sum(1, keepdims=True))
            grads["att"] = np.einsum("nt,ntk->k", ds, h)
            dh = dh + ds[:, :, None] * self.att
        dh = dh * (h > 0)
        grads["conv"], grads["bias"] = np.einsum("ntq,ntk->qk", w, dh), dh.sum((0, 1))
        return grads

    def _descend(self, gradients) -> ConvEncoder:
        """Adam's steps; gradients() gives those over all rows for the weights as they are."""
        state = {k: [0.0, 0.0] for k in ("conv", "bias", "att", "out", "off")}
        for t in range(1, self.epochs + 1):
            for k, g in gradients().items():
                m, v = state[k]
                m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
                state[k] = [m, v]
                setattr(self, k, getattr(self, k) - self.rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8))
        return self

    def fit(self, x: np.ndarray, labels: np.ndarray) -> ConvEncoder:
        self._start(np.unique(labels))
        return self._descend(lambda: self._gradients(x, labels, len(x)))

    def fit_rows(self, x: DataFrame, block: int = 512, tasks: int = 32) -> ConvEncoder:
        """fit() on all rows of x(values, label) in the cluster: each step, a task sends the sums of its gradients."""
        x = stored(x.select("values", "label").repartition(tasks, F.xxhash64("values")), "train")
        counts = x.groupBy("label").count().collect()
        self._start(np.array(sorted(r["label"] for r in counts)))
        total, names = sum(r["count"] for r in counts), ("out", "off", "att", "conv", "bias")
        sc = x.sparkSession.sparkContext

        def gradients():
            shared = sc.broadcast(self)

            def run(batches):
                from pyspark import TaskContext

                net, sums = shared.value, None
                for b in batches:
                    for i in range(0, len(b), block):
                        part = b.slice(i, block)
                        g = net._gradients(matrix(part.column(0)), part.column(1).to_numpy(), total)
                        flat = np.concatenate([g[k].ravel() for k in names])
                        sums = flat if sums is None else sums + flat
                if sums is not None:
                    yield pa.RecordBatch.from_arrays([pa.array([TaskContext.get().partitionId()], pa.int64()), pa.array([sums.tolist()], pa.list_(pa.float64()))], names=["task", "sums"])

            flat = np.sum([s for _, s in sorted(map(tuple, x.mapInArrow(run, "task long, sums array<double>").collect()))], axis=0)
            shared.unpersist()
            out, at = {}, 0
            for k in names:
                shape = getattr(self, k).shape
                size = int(np.prod(shape))
                out[k], at = flat[at : at + size].reshape(shape), at + size
            return out

        return self._descend(gradients)

    def transform(self, x: np.ndarray) -> np.ndarray:
        return self._forward(x)[3]

    def predict(self, x: np.ndarray) -> np.ndarray:
        return self.classes[(self.transform(x) @ self.out + self.off).argmax(1)]
