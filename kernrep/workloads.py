"""The experiments, re-expressed on the given tables.

A data set is a view. w01 and w03 take whole views by the distributed operators. In the others sets are united into one DataFrame
and each is worked on by one task (``per_dataset``), which takes at most ``MOST`` series a set or fewer. The representation itself has no such bound. Where an
experiment scales, it runs the distributed pipeline.
"""

from __future__ import annotations

import time
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from .functions import spectral
from .functions.kernels import Kernel
from .operators import classify, cluster, kshape, landmarks, learned, measures, pairs, reductions, representation, sampling, search, series, tuner, visual
from .operators.blocks import map_rows
from .operators.search import operational_power, pruning_power
from .schemas import RESULTS
from .session import stored
from .sources.views import view
from .sources.walks import walks

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}

#: Most series of a set in experiments whose baselines need all pairs; a set is thinned to it by md5 order.
MOST = 400
LABELLED = ("planted", "emb", "supp_month", "user_day")
ALL = ("planted", "walk", "emb", "supp_month", "part_month", "cust_month", "user_day")


def query(f):
    QUERIES[f.__name__] = f
    return f


def sets(spark: SparkSession, sf_dir: str, names=LABELLED, most: int = MOST) -> DataFrame:
    """(dataset, series_id, values, label, split) of several views, each z-normalised, at most ``most`` rows by md5 order."""
    out = None
    for n in names:
        x = series.znormalize(view(spark, sf_dir, n)).orderBy(F.md5(F.col("series_id").cast("string"))).limit(most)
        x = x.select(F.lit(n).alias("dataset"), "series_id", "values", "label", "split")
        out = x if out is None else out.unionAll(x)
    return out


def per_dataset(x: DataFrame, f: Callable, schema: str = RESULTS) -> DataFrame:
    """f(name, block, ids, labels, test flags) -> rows, once a data set."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("series_id")
        labels = pdf["label"].fillna(-1).to_numpy(dtype=int)
        rows = f(pdf["dataset"].iloc[0], np.array(pdf["values"].tolist()), pdf["series_id"].to_numpy(), labels, (pdf["split"] == "test").to_numpy())
        names = [c.strip().split()[0] for c in schema.split(",")]
        return pd.DataFrame(rows, columns=names)

    return x.groupBy("dataset").applyInPandas(run, schema)


def timed(f, *a, **k):
    """(result, seconds on the clock): for work of the whole cluster."""
    t = time.perf_counter()
    return f(*a, **k), time.perf_counter() - t


def cpu(f, *a, **k):
    """(result, seconds of processor time): for work of one task."""
    t = time.process_time()
    return f(*a, **k), time.process_time() - t


def tested(df: DataFrame, larger_is_better: bool = True) -> DataFrame:
    """Average ranks with Friedman's test and the cliques of Nemenyi's; the experiment runs once, its results are stored."""
    return measures.tested_ranks(stored(df, "results"), larger_is_better)


def _score(pred, true) -> float:
    return float((pred == true).mean())


def _nn(dist: np.ndarray, labels: np.ndarray) -> np.ndarray:
    return labels[np.round(dist, 9).argmin(1)]


def _rep(x, ids, test, **p):
    """A model learnt on the train rows and both parts' columns."""
    p = {"d": 40, "gammas": (1.0, 2.0, 5.0, 10.0, 20.0), **p}
    m = representation.learn_block(x[~test], ids[~test], **p)
    return m, m.project(x[~test]), m.project(x[test])


def whole(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, DataFrame]:
    """(train, test): all rows of a view, z-normalised."""
    x = series.znormalize(view(spark, sf_dir, name)).select("series_id", "values", "label", "split").cache()
    return x.where("split <> 'test'"), x.where("split = 'test'")


def _nn_score(train: DataFrame, test: DataFrame, dist: Callable) -> float:
    """1-NN accuracy: the train rows are broadcast in runs, each keeps a test row's nearest; ties to the smaller id."""
    out = None
    for ids, block, labels in pairs.runs(train, 2000):
        shared = train.sparkSession.sparkContext.broadcast((block, labels))

        def run(v: np.ndarray, shared=shared) -> dict:
            d = np.round(dist(v, shared.value[0]), 9)
            at = d.argmin(1)
            return {"d": d[np.arange(len(v)), at], "pred": shared.value[1][at]}

        part = map_rows(test, run, {"d": "double", "pred": "int"}, keep=("series_id", "label"), rows=64).withColumn("first", F.lit(int(ids[0])))
        out = part if out is None else out.unionAll(part)
    best = out.groupBy("series_id", "label").agg(F.min_by("pred", F.struct("d", "first")).alias("pred"))
    return pairs.accuracy(best).first()["accuracy"]


def _columns(x: DataFrame, f: Callable[[np.ndarray], np.ndarray]) -> DataFrame:
    return map_rows(x, lambda v: {"z": f(v)}, {"z": "array<double>"}, keep=("series_id", "label", "split")).withColumnRenamed("z", "values")


def _embedded(model, x: DataFrame) -> DataFrame:
    return model.transform(x, ("series_id", "label", "split")).withColumnRenamed("z", "values")


@query
def w01_width20_accuracy(spark, sf):
    """1-NN accuracy over whole views: raw shape distance, spectral coefficients and the representation at width 20."""
    out = []
    for name in LABELLED:
        train, test = whole(spark, sf, name)
        p, s = timed(_nn_score, train, test, pairs.measure("sbd"))
        out.append((name, "sbd_raw", 0, p, s))
        p, s = timed(_nn_score, *(_columns(x, lambda v: reductions.dft(v, 20)) for x in (train, test)), pairs.ed)
        out.append((name, "dft", 0, p, s))
        m = representation.learn_representation(train, d=40, gammas=(1.0, 2.0, 5.0, 10.0, 20.0), k=20)
        p, s = timed(_nn_score, _embedded(m, train), _embedded(m, test), pairs.ed)
        out.append((name, "rep", 0, p, s))
    return spark.createDataFrame(out, RESULTS)


@query
def w02_energy_curve(spark, sf):
    """Correlations of a pair of walks of 1024 points, whole and at 90 % of the power: each the sums of 16 vectors of ``embeddings`` in a row, by their ids."""
    from .sources.tables import table

    e = table(spark, sf, "embeddings").where(F.size("embedding") == 64).select("vec_id", F.transform("embedding", lambda q: q.cast("double")).alias("v")).orderBy("vec_id").limit(32)
    v = spectral.znorm(np.array([r["v"] for r in sorted(e.collect(), key=lambda r: r["vec_id"])]).reshape(2, 1024).cumsum(1))
    a, b = spectral.spectra(v), spectral.spectra(v, energy=0.9)
    c, cut = spectral.ncc(a[:1], a[1:])[0, 0], spectral.ncc(b[:1], b[1:])[0, 0]
    lag = np.arange(-1023, 1024)
    rows = [(int(k), float(c[k % a.length]), float(cut[k % a.length]), int(b.bins.max())) for k in lag]
    return spark.createDataFrame(rows, "lag int, exact double, cut double, bins int")


@query
def w03_gamma_sweep(spark, sf):
    """Per gamma: components for 90 % of the variance and 1-NN accuracy with them, over the whole view."""
    train, test = whole(spark, sf, "planted")
    out = []
    for g in tuner.GRID:
        m = representation.learn_representation(train, d=40, gamma=float(g), f=0.9, method="random")
        out.append(("planted", float(g), m.k, _nn_score(_embedded(m, train), _embedded(m, test), pairs.ed)))
    return spark.createDataFrame(out, "dataset string, gamma double, k int, accuracy double")


def _kernel_svm(x, y, test, kernel):
    k = kernel.gram(x)
    return classify.kernel_svm(k[np.ix_(~test, ~test)], y[~test], k[np.ix_(test, ~test)], [1.0, 32.0])[0]


@query
def w04_svm_shift_vs_alignment(spark, sf):
    """Accuracy and seconds of support vectors on the shift and the alignment kernel."""

    def f(name, x, ids, y, test):
        sigma = float(np.median(np.abs(x[:50, None] - x[None, :50])) * np.sqrt(x.shape[1]) / 10 * 4)
        out = []
        for m, k in (("shift", Kernel("shift", {"gamma": 5.0})), ("alignment", Kernel("alignment", {"sigma": max(sigma, 0.5)}))):
            p, s = cpu(_kernel_svm, x, y, test, k)
            out.append((name, m, 0, _score(p, y[test]), s))
        return out

    shift = F.max(F.when(F.col("method") == "shift", F.col("seconds"))).over(W.partitionBy("dataset"))
    return per_dataset(sets(spark, sf, LABELLED, 150), f).withColumn("ratio", F.col("seconds") / shift)


def _classifiers(name, x, ids, y, test):
    out = []

    def add(method, f):
        p, s = cpu(f)
        out.append((name, method, 0, _score(p, y[test]), s))

    few = {k: classify.ENSEMBLE[k][:1] for k in classify.ENSEMBLE}
    add("shift_svm", lambda: _kernel_svm(x, y, test, Kernel("shift", {"gamma": 5.0})))
    add("shift99_svm", lambda: _kernel_svm(x, y, test, Kernel("shift", {"gamma": 5.0, "energy": 0.99})))
    add("alignment_svm", lambda: _kernel_svm(x, y, test, Kernel("alignment", {"sigma": 4.0})))
    add("sbd_1nn", lambda: _nn(pairs.measure("sbd")(x[test], x[~test]), y[~test]))
    add("cdtw_1nn", lambda: _nn(pairs.measure("cdtw", window=0.05)(x[test], x[~test]), y[~test]))
    add("ed_1nn", lambda: _nn(pairs.ed(x[test], x[~test]), y[~test]))
    add("ensemble_11", lambda: classify.ensemble_votes(x[~test], y[~test], x[test], few)[0])
    add("ensemble_35", lambda: classify.collective_votes(x[~test], y[~test], x[test], few))
    return out


@query
def w05_classifier_ranking(spark, sf):
    """Average ranks of all classifiers over the labelled sets (members of the ensembles with one setting each)."""
    r = per_dataset(sets(spark, sf, ("planted", "supp_month", "emb"), 100), _classifiers)
    return tested(r)


@query
def w06_energy_levels(spark, sf):
    """Accuracy, kept bins and seconds of the kernel at 90, 99 and 100 % of the power."""

    def f(name, x, ids, y, test):
        out = []
        for e in (0.9, 0.99, 1.0):
            k = Kernel("shift", {"gamma": 5.0, "energy": e})
            p, s = cpu(_kernel_svm, x, y, test, k)
            out.append((name, e, float(spectral.spectra(x, energy=e).bins.mean()), _score(p, y[test]), s))
        return out

    return per_dataset(sets(spark, sf, ("planted", "walk")), f, "dataset string, energy double, bins double, accuracy double, seconds double")


def _dictionary_error(x, ids, d, method, gamma=5.0, seed=0):
    """Relative error of the Nyström approximation with a dictionary of d series."""
    kernel = Kernel("shift", {"gamma": gamma})
    k = kernel.gram(x)
    g = landmarks.choose_block(x, ids, d, method, kernel, seed)
    z = representation.embedding_model(g, kernel).embed(x)
    return measures.frobenius(k, z)[1]


@query
def w07_kshape_vs_random(spark, sf):
    def f(name, x, ids, y, test):
        return [(name, m, 0, *cpu(_dictionary_error, x, ids, 20, m)) for m in ("kshape", "random")]

    r = stored(per_dataset(sets(spark, sf, ALL, 200), f), "results")
    test = measures.wilcoxon(r, "kshape", "random").select("n", "w_plus", "w_minus", "z")
    return measures.normalised_accuracy(r).join(F.broadcast(test))  # one row


@query
def w08_error_by_landmarks(spark, sf):
    """Error for 10 to 100 landmarks by every dictionary method."""

    def f(name, x, ids, y, test):
        return [(name, m, d, *cpu(_dictionary_error, x, ids, d, m)) for d in range(10, 101, 10) for m in landmarks.METHODS[:-1]]

    return per_dataset(sets(spark, sf, ("part_month", "planted"), 300), f)


@query
def w09_dictionary_ranking(spark, sf):
    def f(name, x, ids, y, test):
        return [(name, m, 0, *cpu(_dictionary_error, x, ids, 20, m)) for m in landmarks.METHODS[:-1]]

    return tested(per_dataset(sets(spark, sf, ALL, 200), f), larger_is_better=False)


def _tuned(x, ids, y, test, rule):
    grid = (1.0, 2.0, 5.0, 10.0, 15.0, 20.0)
    if rule == "loo":
        t = tuner.select_gamma_loo(x[~test], y[~test], grid)
        return _rep(x, ids, test, gamma=float(t["gamma"].iloc[int(t["accuracy"].argmax())]))
    return _rep(x, ids, test, gammas=grid, rule=rule)


def _tuners(name, x, ids, y, test):
    out = []
    for rule in ("vct", "min_var", "max_var", "loo"):
        (m, a, b), s = cpu(_tuned, x, ids, y, test, rule)
        out.append((name, rule, m.k, _score(_nn(pairs.ed(b, a), y[~test]), y[test]), s))
    return out


@query
def w10_tuner_accuracy(spark, sf):
    return tested(per_dataset(sets(spark, sf, LABELLED, 200), _tuners))


@query
def w11_tuner_length(spark, sf):
    r = per_dataset(sets(spark, sf, LABELLED, 200), _tuners).withColumn("score", F.col("run").cast("double"))
    return tested(r, larger_is_better=False)


@query
def w12_pruning_power(spark, sf):
    """Pruning by the representation's (alone, and with the residual outside of its columns), the envelope's and the spectral bound at width 10; every tenth series is a query."""
    from .methods import keogh_block

    def f(name, x, ids, y, test):
        q = ids % 10 == 0
        if not q.any():
            q[:1] = True
        m = representation.learn_block(x[~q], ids[~q], d=40, k=10)  # bandwidth by the label-free rule
        za, zb = m.project(x[q]), m.project(x[~q])
        ra, rb = (np.sqrt(np.maximum(1 - (z * z).sum(1), 0)) for z in (za, zb))
        true = np.sqrt(np.maximum(2 - 2 * m.kernel.block(m.kernel.prepare(x[q]), m.kernel.prepare(x[~q])), 0))
        out = []
        for method, low, true in (
            ("rep", pairs.ed(za, zb), true),
            ("rep_residual", search.bounds(za, ra, zb, rb)[0], true),
            ("keogh", keogh_block(x[q], x[~q], 0.05), pairs.measure("cdtw", window=0.05)(x[q], x[~q])),
            ("dft", pairs.ed(reductions.dft(x[q], 10), reductions.dft(x[~q], 10)), pairs.ed(x[q], x[~q])),
        ):
            out.append((name, method, 0, pruning_power(low, true), operational_power(low, true)))
        return out

    return per_dataset(sets(spark, sf, ALL, 300), f, "dataset string, method string, run int, score double, operational double")


def _representations(name, x, ids, y, test):
    out = []

    def add(method, f):
        (a, b), s = cpu(f)
        out.append((name, method, 0, _score(classify.linear_svm_block(a, y[~test], b), y[test]), s))

    def net():
        e = learned.ConvEncoder(20, epochs=60).fit(x[~test], y[~test])
        return e.transform(x[~test]), e.transform(x[test])

    def atoms():
        a = learned.sidl_fit(x[~test], 20, rounds=5)
        return learned.sidl_code(x[~test], a, 0.1)[0], learned.sidl_code(x[test], a, 0.1)[0]

    series_ = learned.random_series(20, 10)
    add("rep", lambda: _rep(x, ids, test, k=20)[1:])
    add("rws", lambda: (learned.rws_block(x[~test], series_), learned.rws_block(x[test], series_)))
    add("sidl", atoms)
    add("spiral", lambda: (lambda z: (z[~test], z[test]))(learned.spiral_fit(x, 20, rounds=8)))
    add("encoder", net)
    return out


@query
def w13_representation_ranking(spark, sf):
    return tested(per_dataset(sets(spark, sf, LABELLED, 150), _representations))


@query
def w14_rep_vs_raw(spark, sf):
    def f(name, x, ids, y, test):
        out = [r for r in _representations(name, x, ids, y, test) if r[1] == "rep"]
        p, s = cpu(_kernel_svm, x, y, test, Kernel("shift", {"gamma": 5.0}))
        out.append((name, "shift_svm", 0, _score(p, y[test]), s))
        p, s = cpu(_kernel_svm, x, y, test, Kernel("alignment", {"sigma": 4.0}))
        out.append((name, "alignment_svm", 0, _score(p, y[test]), s))
        d, s = cpu(pairs.measure("sbd"), x[test], x[~test])
        return out + [(name, "sbd_1nn", 0, _score(_nn(d, y[~test]), y[test]), s)]

    return per_dataset(sets(spark, sf, LABELLED, 120), f)


def _clusterings(name, x, ids, y, test, seeds=range(10)):
    c = len(np.unique(y))
    m = representation.learn_block(x, ids, d=40, gammas=(1.0, 5.0, 10.0), f=0.95)
    z = m.project(x)
    rws_z = learned.rws_block(x, learned.random_series(20, 10))
    atoms = learned.sidl_code(x, learned.sidl_fit(x, 20, rounds=4), 0.1)[0]
    spiral = learned.spiral_fit(x, 20, rounds=6)
    out = []
    for s in seeds:
        for method, f in (
            ("rep_spectral", lambda: cluster.spectral_block(z, c, s)), ("kshape", lambda: kshape.fit_block(x, c, 10, s, ids=ids)[1]), ("kmeans_ed", lambda: cluster.kmeans_block(x, c, s)),
            ("rws_kmeans", lambda: cluster.kmeans_block(rws_z, c, s)), ("sidl_kmeans", lambda: cluster.kmeans_block(atoms, c, s)), ("spiral_kmeans", lambda: cluster.kmeans_block(spiral, c, s)),
        ):
            labels, t = cpu(f)
            out.append((name, method, s, cluster.rand_block(y, labels), t))
    return out


@query
def w15_clustering(spark, sf):
    r = per_dataset(sets(spark, sf, ("planted", "emb"), 200), _clusterings)
    return r.groupBy("dataset", "method").agg(F.avg("score").alias("rand"), F.avg("seconds").alias("seconds"), F.count("*").alias("runs"))


@query
def w16_clustering_ranking(spark, sf):
    r = per_dataset(sets(spark, sf, LABELLED, 120), _clusterings)
    return tested(r.groupBy("dataset", "method").agg(F.avg("score").alias("score")))


@query
def w17_sampling_ranking(spark, sf):
    """As many diverse samples as classes (ten where there are none): error with the samples as landmarks, mean of ten runs."""

    def f(name, x, ids, y, test):
        kernel = Kernel("shift", {"gamma": 5.0})
        k = kernel.gram(x)
        z = representation.learn_block(x, ids, d=40, gamma=5.0, f=0.95).project(x)
        c = len(np.unique(y)) if y.max() > 0 else 10
        out = []
        for s in range(10):
            for method, pick in (("rep_dpp", lambda: sampling.dpp_block(z, ids, c, s)), ("afkmc2", lambda: landmarks.afkmc2(x, ids, c, s)), ("gibbs_dpp", lambda: landmarks.gibbs_dpp(k, c, s))):
                at, t = cpu(pick)
                e = representation.embedding_model(x[at], kernel).embed(x)
                near = y[at][kernel.gram(x, x[at]).argmax(1)]
                out.append((name, method, s, measures.frobenius(k, e)[1], cluster.rand_block(y, near)))
        return out

    r = per_dataset(sets(spark, sf, ALL, 200), f, "dataset string, method string, run int, score double, rand double")
    mean = r.groupBy("dataset", "method").agg(F.avg("score").alias("score"), F.avg("rand").alias("rand"))
    return tested(mean, larger_is_better=False)


@query
def w18_visual_error(spark, sf):
    """Error of the similarity matrix from the exact map at 85 and 90 % and the representation at 90 and 95 %."""

    def f(name, x, ids, y, test):
        kernel = Kernel("shift", {"gamma": 5.0})
        k = kernel.gram(x)
        out = []
        for m, p in (("kpca_85", 0.85), ("kpca_90", 0.9)):
            z, s = cpu(visual.kpca_block, k, p)
            out.append((name, m, z.shape[1], measures.frobenius(k, z)[1], s))
        for m, p in (("rep_90", 0.9), ("rep_95", 0.95)):
            z, s = cpu(lambda p=p: representation.learn_block(x, ids, d=100, gamma=5.0, f=p, method="random").project(x))
            out.append((name, m, z.shape[1], measures.frobenius(k, z)[1], s))
        return out

    return per_dataset(sets(spark, sf, ("planted", "walk", "part_month", "cust_month"), 300), f)


def learn_and_cluster(spark: SparkSession, rows: int, m: int, d: int, c: int = 5, partitions: int = 8) -> list[tuple]:
    """Seconds by stage of the whole distributed pipeline on synthetic walks."""
    from .session import fresh_path

    x = walks(spark, rows, m, partitions=partitions)
    out = []
    model, s = timed(representation.learn_representation, series.znormalize(x), d=d, gamma=5.0, k=10, method="random", rows=max(1000, d))
    out.append((rows, m, d, "learn", s))
    path = fresh_path(spark, "walk-rep")
    _, s = timed(lambda: model.transform(series.znormalize(x)).write.parquet(path))
    out.append((rows, m, d, "embed", s))
    _, s = timed(lambda: cluster.kmeans(spark.read.parquet(path), c, max_iter=5).groupBy("cluster").count().collect())
    return out + [(rows, m, d, "kmeans", s)]


SCALE = "n int, m int, d int, stage string, seconds double"


@query
def w19_scale_rows(spark, sf):
    """Seconds by number of series and of landmarks; larger runs by bench.py --scale."""
    rows = [r for n in (1000, 4000) for d in (25, 50) for r in learn_and_cluster(spark, n, 64, d)]
    return spark.createDataFrame(rows, SCALE)


@query
def w20_scale_length(spark, sf):
    """Seconds by length; by cores it is bench.py --cores, as a session's cores are fixed."""
    rows = [r for m in (64, 128, 256) for r in learn_and_cluster(spark, 1000, m, 25)]
    return spark.createDataFrame(rows, SCALE)


@query
def w21_meter_groups(spark, sf):
    """Days of users grouped by their representation: hourly profile and size of each group."""
    raw = stored(view(spark, sf, "user_day"), "days")  # many passes read it
    x = series.znormalize(raw)
    model = representation.learn_representation(x, d=60, gamma=5.0, f=0.95, method="kshape", max_iter=5, rereadable=True)
    got = cluster.kmeans(stored(model.transform(x), "rep"), 5)
    hours = raw.join(got, "series_id").select("cluster", F.posexplode("values").alias("hour", "value"))
    return hours.groupBy("cluster", "hour").agg(F.avg("value").alias("mean"), F.count("*").alias("size"))


@query
def w12_two_round_search(spark, sf):
    """Part of the pairs that the distributed two-round search leaves unverified, on the larger store of months."""
    x = stored(series.znormalize(view(spark, sf, "part_month")), "months")
    m = representation.learn_representation(x, d=60, gamma=5.0, k=10, method="random")
    q = x.where("series_id % 100 = 0")
    found = search.knn(q, x, m, 1)
    n, nq = x.count(), q.count()
    return found.agg((1 - F.sum("verified") / float(n * nq)).alias("power"), F.count("*").alias("queries"))

