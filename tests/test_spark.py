"""Operators on DataFrames: same results whatever the partitioning, edges, persistence, plans, statistics."""

import functools

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from kernrep import methods, schemas, workloads
from kernrep.functions import elastic, spectral
from kernrep.functions.kernels import Kernel
from kernrep.operators import blocks, cluster, kshape, landmarks, learned, measures, pairs, reductions, representation, sampling, search, series, visual
from kernrep.plans import lazy
from kernrep.sources.walks import walks


@pytest.fixture(scope="module")
def x(spark):
    return series.znormalize(walks(spark, 150, 32, seed=4, partitions=3)).withColumn("split", F.lit("train")).cache()


@pytest.fixture(scope="module")
def block(x):
    p = x.orderBy("series_id").toPandas()
    return np.array(p["values"].tolist())


@pytest.fixture(scope="module")
def model(x):
    return representation.learn_representation(x, d=30, gamma=5.0, method="random", k=8)


def z_of(rep):
    return np.array(rep.orderBy("series_id").toPandas()["z"].tolist())


def test_znormalize_equals_numpy(spark):
    rows = [(0, [1.0, 2.0, 4.0]), (1, [3.0, 3.0, 3.0]), (2, [-1e9, 0.0, 1e9])]
    got = series.znormalize(spark.createDataFrame(rows, "series_id long, values array<double>")).orderBy("series_id").toPandas()
    assert np.allclose(np.array(got["values"].tolist()), spectral.znorm(np.array([r[1] for r in rows])))


def test_walks_do_not_depend_on_partitions(spark):
    a, b = (walks(spark, 20, 8, partitions=p).orderBy("series_id").toPandas() for p in (1, 7))
    assert a.equals(b)


def test_validation(spark):
    bad = spark.createDataFrame([(0, [1.0, None]), (1, [float("nan"), 1.0]), (2, [1.0, 2.0]), (3, []), (4, None), (5, [1.0])], "series_id long, values array<double>")
    assert [r.series_id for r in schemas.validate_series(bad, 2, "drop").collect()] == [2]
    assert {r.series_id for r in schemas.validate_series(bad, 2, "repair").collect()} == {0, 1, 2}
    with pytest.raises(ValueError):
        schemas.validate_series(bad, 2)
    with pytest.raises(Exception, match="unequal"):
        representation.sd_matrix(bad.where("series_id IN (2, 5)").coalesce(1), np.ones((1, 2)), Kernel("linear")).collect()


def test_pipeline_ignores_partitioning(x, model):
    again = representation.learn_representation(x.repartition(7), d=30, gamma=5.0, method="random", k=8)
    assert np.allclose(model.landmarks, again.landmarks) and np.allclose(z_of(model.transform(x)), z_of(again.transform(x.repartition(5))), atol=1e-6)


def test_transform_equals_block(x, block, model):
    assert np.allclose(z_of(model.transform(x)), model.project(block), atol=1e-9)
    c, n = representation.gram_of(x, representation.embedding_model(model.landmarks, model.kernel))
    z = representation.embedding_model(model.landmarks, model.kernel).embed(block)
    assert n == 150 and np.allclose(c, z.T @ z)


def test_full_pipeline_with_tuner(x):
    m = representation.learn_representation(x, d=30, f=0.9, gammas=(1.0, 5.0, 20.0), max_iter=4)
    assert m.info["gamma"] in (1.0, 5.0, 20.0) and 1 <= m.k <= 30
    fd = representation.learn_representation(x, d=30, f=0.9, gamma=m.info["gamma"], eig="fd", b=80, max_iter=4)
    assert fd.k == m.k


def test_save_and_load(spark, x, model, tmp_path):
    model.save(spark, str(tmp_path / "m"))
    assert np.allclose(z_of(representation.RepModel.load(spark, str(tmp_path / "m")).transform(x)), z_of(model.transform(x)))


def test_empty_and_tiny_inputs(spark, model):
    none = spark.createDataFrame([], "series_id long, values array<double>")
    assert model.transform(none).count() == 0
    few = walks(spark, 3, 16)
    m = representation.learn_representation(few, gamma=5.0)
    assert m.transform(few).count() == 3
    one = representation.learn_representation(walks(spark, 1, 16), d=1, gamma=5.0)
    assert one.k == 1


def test_search_equals_brute_force(x, block, model):
    k = model.kernel.gram(block)
    d = np.round(np.sqrt(np.maximum(2 - 2 * k, 0)), 9)
    np.fill_diagonal(d, np.inf)
    q = x.where("series_id % 10 = 0")
    got = {(r.query_id, r["rank"]): r.series_id for r in search.knn(q, x.repartition(6), model, 3).collect()}
    for i in range(0, 150, 10):
        want = np.lexsort((np.arange(150), d[i]))[:3]
        assert [got[i, r] for r in (1, 2, 3)] == want.tolist()
    found = {(r.query_id, r.series_id) for r in search.range_search(q, x, model, 0.5).collect()}
    assert found == {(i, j) for i in range(0, 150, 10) for j in np.flatnonzero(d[i] <= 0.5)}


def test_lazy_rules(spark, x, model, tmp_path):
    q = x.where("series_id % 50 = 0")
    exact = lazy.KnnExact(queries=q, k=2, model=model, child=lazy.Scan(df=x))
    assert isinstance(lazy.optimize(exact), lazy.BoundAndVerify)
    a, b = (sorted(map(tuple, lazy.run(p).select("query_id", "series_id", "rank").collect())) for p in (exact, lazy.optimize(exact)))
    assert a == b
    store = lazy.store_columns(model.transform(x), model.k, str(tmp_path / "z"))
    plan = lazy.optimize(lazy.Prefix(q=3, child=store))
    df = lazy.run(plan, spark)
    assert plan.take == 3 and "z4" not in df._jdf.queryExecution().executedPlan().toString() and np.allclose(z_of(df), z_of(model.transform(x))[:, :3])
    assert "BoundAndVerify" in lazy.explain(exact) and "KnnExact" in lazy.explain(exact)


def test_scan_prunes_columns(spark):
    from kernrep.sources.tables import table

    plan = table(spark, "/root/testdata/sf0.001", "lineitem").where("l_suppkey = 3").groupBy("l_suppkey").agg(F.sum("l_quantity"))._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(l_suppkey), EqualTo(l_suppkey,3)]" in plan and "l_comment" not in plan and "ReadSchema: struct<l_suppkey:bigint,l_quantity:double>" in plan


def test_nearest_in_runs(spark, x, block, monkeypatch):
    monkeypatch.setattr(pairs, "MOST", 40)
    got = pairs.nearest(x.withColumn("label", F.lit(0)), x, pairs.ed)
    d = np.round(pairs.ed(block, block), 9)
    np.fill_diagonal(d, np.inf)
    assert {r.query_id: r.series_id for r in got.collect()} == dict(enumerate(d.argmin(1)))
    assert len(list(pairs.runs(x.withColumn("label", F.lit(0)), 40))) == 4


_ALL_PAIRS = ["ncc_lags", "sbd_pairs", "shift_kernel_raw", "dtw_pairs", "cdtw5_pairs", "dft_lb_pairs", "two_step_knn", *(f"elastic_{n}" for n in ("ddtw", "wdtw", "wddtw", "lcss", "msm", "twe", "erp"))]


@pytest.mark.parametrize("name", _ALL_PAIRS)
def test_pair_queries_take_all_runs(spark, monkeypatch, name):
    few = series.znormalize(walks(spark, 12, 30, seed=6, partitions=2)).withColumn("label", F.lit(0)).cache()
    monkeypatch.setattr(methods, "z", lambda *a: few)
    plain = lambda: sorted(tuple(round(v, 6) if isinstance(v, float) else v for v in r) for r in methods.QUERIES[name](spark, "").collect())
    want = plain()
    monkeypatch.setattr(pairs, "runs", functools.partial(pairs.runs, most=1 if name == "two_step_knn" else 5))
    assert plain() == want and want


def test_search_goes_by_blocks_of_queries(x, model, monkeypatch):
    knn, near = (lambda: sorted(map(tuple, search.knn(x, x, model, 2).collect()))), (lambda: sorted(map(tuple, search.range_search(x, x, model, 0.5).collect())))
    want = knn(), near()
    monkeypatch.setattr(search, "MOST_QUERIES", 60)
    assert (knn(), near()) == want and len(want[0]) == 300


def test_streams_are_drained_however_long_they_take(spark, tmp_path, monkeypatch):
    """A wait with a limit is over at once here: what waits without one has all rows."""
    from pyspark.sql.streaming.query import StreamingQuery

    from kernrep.streaming import events

    wait = StreamingQuery.awaitTermination
    monkeypatch.setattr(StreamingQuery, "awaitTermination", lambda q, timeout=None: wait(q) if timeout is None else wait(q, 0.001))
    spark.range(60).select(F.array(*(F.col("id") * k + 1.0 for k in range(4))).alias("values")).write.parquet(str(tmp_path / "s"))
    stream = lambda: spark.readStream.schema("values array<double>").parquet(str(tmp_path / "s"))
    assert events.drain(stream()).count() == 60
    assert events.sketch_sink(stream(), 8).count == 60


@pytest.mark.parametrize("name", ["learned_sidl", "learned_spiral", "leverage_sum", "reduce_vq_paa", "w21_meter_groups"])
def test_samples_of_learnt_queries(spark, monkeypatch, name):
    """What the queries learn from: the operators' samples, and all rows for leverage."""
    few = series.znormalize(walks(spark, 420, 24, seed=6, partitions=2)).cache()
    taken = []

    def note(x, rows=blocks.SAMPLE_ROWS, *a, real=blocks.sample, **k):
        taken.append(rows)
        return real(x, min(rows, 50), *a, **k)

    for m in (learned, reductions, landmarks, representation, methods):
        monkeypatch.setattr(m, "sample", note, raising=False)
    monkeypatch.setattr(methods, "z", lambda *a: few)
    leverage = landmarks.leverage
    monkeypatch.setattr(landmarks, "leverage", lambda k, r, *a: taken.append(len(k)) or leverage(k, r, *a))
    (methods.QUERIES | workloads.QUERIES)[name](spark, "/root/testdata/sf0.001")
    assert taken and min(taken) >= {"learned_spiral": 2000, "leverage_sum": 420}.get(name, blocks.SAMPLE_ROWS)


def test_spiral_keeps_fitted_rows_and_places_others_by_nearest(spark):
    x = series.znormalize(walks(spark, 40, 16, seed=3, partitions=2))
    ids, block = blocks.sample(x, 30)
    z = learned.spiral_fit(block, 3)
    got = {r.series_id: np.array(r.z) for r in learned.spiral(x, 3, rows=30, near=8).collect()}
    assert len(got) == 40 and all(np.allclose(got[i], v) for i, v in zip(ids, z))
    for r in x.where(~F.col("series_id").isin([int(i) for i in ids])).collect():
        v = np.array(r["values"])
        d2 = elastic.all_pairs(elastic.dtw, v[None], block, window=0.1)[0] ** 2
        at = np.argsort(d2, kind="stable")[:8]
        assert np.allclose(got[r.series_id], np.linalg.pinv(z[at], rcond=1e-6) @ ((v @ v + (block[at] ** 2).sum(1) - d2[at]) / 2))


@pytest.mark.parametrize("name", ["w01_width20_accuracy", "w03_gamma_sweep"])
def test_workloads_over_whole_views(spark, monkeypatch, name):
    """More rows than MOST; the test rows past it are what spectral coefficients and raw shapes are scored on, too."""
    x = series.znormalize(walks(spark, 500, 24, seed=8, partitions=2)).withColumn("label", (F.col("series_id") % 3).cast("int")).withColumn("split", F.when(F.col("series_id") % 5 == 0, "test").otherwise("train"))
    monkeypatch.setattr(workloads, "view", lambda *a: x)
    monkeypatch.setattr(workloads, "LABELLED", ("a",))
    monkeypatch.setattr(workloads.tuner, "GRID", (5,))
    seen = []
    count = pairs.accuracy
    monkeypatch.setattr(pairs, "accuracy", lambda p: seen.append(p.count()) or count(p))
    got = workloads.QUERIES[name](spark, "").collect()
    assert seen == [100] * (3 if name.startswith("w01") else 1)
    if name.startswith("w01"):
        p = x.orderBy("series_id").toPandas()
        v, y, test = np.array(p["values"].tolist()), p["label"].to_numpy(), (p["split"] == "test").to_numpy()
        for method, d in (("sbd_raw", pairs.measure("sbd")(v[test], v[~test])), ("dft", pairs.ed(reductions.dft(v[test], 20), reductions.dft(v[~test], 20)))):
            want = (y[~test][np.round(d, 9).argmin(1)] == y[test]).mean()
            assert [r.score for r in got if r.method == method] == [pytest.approx(want)]


def test_landmark_sweep_has_every_step(spark, monkeypatch):
    x = series.znormalize(walks(spark, 110, 16, seed=8, partitions=1)).select(F.lit("a").alias("dataset"), "series_id", "values", F.lit(0).alias("label"), F.lit("train").alias("split"))
    monkeypatch.setattr(workloads, "sets", lambda *a: x)
    monkeypatch.setattr(workloads.landmarks, "METHODS", ("random", "kmeans"))
    got = workloads.QUERIES["w08_error_by_landmarks"](spark, "").collect()
    assert sorted({r.run for r in got}) == list(range(10, 101, 10))


def test_distributed_kshape(x, block):
    g = kshape.fit(x, 3, 4, refine="gram")
    want = kshape.fit(x.repartition(9), 3, 4, refine="gram")
    assert np.allclose(g, want, atol=1e-6) and g.shape == (3, 32)


def test_gaussian_mixture_is_partition_free(x):
    a, b = (landmarks.landmarks(d, 4, "gauss_proj", all_rows=True) for d in (x, x.repartition(5)))
    assert np.allclose(a, b)


def test_spectral_and_dpp(x, model):
    rep = model.transform(x).cache()
    u = cluster.spectral_rows(rep, 3)
    assert np.allclose([np.linalg.norm(r.u) for r in u.collect()], 1)
    z = z_of(rep)
    assert np.allclose([r.degree for r in cluster.degrees(rep).orderBy("series_id").collect()], z @ z.sum(0))
    got = [r.series_id for r in sampling.rep_dpp(rep, 5, seed=3).orderBy("step").collect()]
    assert got == sampling.dpp_block(z, np.arange(150), 5, 3).tolist()
    assert visual.rep_kpca(rep).select(F.size("z")).distinct().collect()[0][0] == 2


def test_kpca_guard(x):
    with pytest.raises(ValueError):
        visual.kpca(x, Kernel("linear"), most=100)


def test_statistics(spark):
    t = pd.DataFrame(
        {"a": [0.9, 0.8, 0.7, 0.95, 0.6, 0.85], "b": [0.8, 0.8, 0.6, 0.9, 0.5, 0.8], "c": [0.7, 0.75, 0.65, 0.9, 0.4, 0.7], "d": [0.6, 0.7, 0.5, 0.8, 0.45, 0.6]}
    )
    rows = [(f"s{i}", m, 0, float(t[m][i])) for i in range(6) for m in t]
    r = spark.createDataFrame(rows, "dataset string, method string, run int, score double")
    want = t.rank(axis=1, ascending=False).mean()
    avg = {q.method: q.avg_rank for q in measures.average_ranks(r).collect()}
    assert avg == pytest.approx(want.to_dict())
    f = measures.friedman(r).first()
    assert f.chi2 == pytest.approx(12 * 6 / (4 * 5) * ((want**2).sum() - 4 * 25 / 4))
    w = measures.wilcoxon(r, "a", "b").first()
    assert (w.n, w.w_plus, w.w_minus) == (5, 15.0, 0.0)  # one tie dropped
    assert measures.nemenyi_cd(4, 6) == pytest.approx(2.569 * np.sqrt(4 * 5 / 36))
    runs = measures.cliques(measures.average_ranks(r), 1.0).collect()
    assert 1 <= len(runs) <= 4


def test_rand_index(spark):
    a, b = np.arange(60) % 4, (np.arange(60) // 3) % 5
    df = spark.createDataFrame([(int(p), int(q)) for p, q in zip(a, b)], "label int, cluster int")
    same = np.mean([(a[i] == a[j]) == (b[i] == b[j]) for i in range(60) for j in range(i)])
    assert cluster.rand_index(df).first().rand == pytest.approx(same) == cluster.rand_block(a, b)


def test_entry_and_registry(spark):
    import __spark_entry__ as e

    q, o = e.queries(), e.oracle_sql()
    assert set(o) <= set(q) and len(q) > 200
    assert e.entry(spark).count() > 0


def test_engine_does_not_need_the_llm_folder():
    import pathlib

    root = pathlib.Path(__file__).parent.parent
    for f in (root / "kernrep").rglob("*.py"):
        if "llm" not in f.parts:
            text = f.read_text()
            assert "kernrep.llm" not in text and "from .llm" not in text and "from ..llm" not in text, f


def test_search_evaluates_only_what_it_counts(x, block, model):
    """``verified`` is the number of pairs whose lower bound is within the query's radius, and fewer than all."""
    from kernrep.operators import search

    q = x.where("series_id % 10 = 0")
    rep = model.transform(x, ("series_id", "values")).cache()
    got = {r.query_id: r.verified for r in search.knn(q, x, model, 2, rep=rep).collect()}
    t = {r.series_id: (np.array(r.z), r.resid) for r in rep.collect()}
    for qid, verified in got.items():
        others = [s for s in t if s != qid]
        gap = np.array([((t[qid][0] - t[s][0]) ** 2).sum() for s in others])
        low = np.sqrt(gap + np.array([(t[qid][1] - t[s][1]) ** 2 for s in others]))
        up = np.sqrt(gap + np.array([(t[qid][1] + t[s][1]) ** 2 for s in others]))
        assert verified == np.count_nonzero(low <= np.sort(up)[1] + 2e-9) <= len(others)


def test_shape_dictionary_goes_over_all_rows(x):
    """Where a table has more rows than the sample, shape clustering takes them all, whatever their partitions."""
    a, b = (representation.learn_representation(y, d=4, gamma=5.0, k=3, rows=10, max_iter=3) for y in (x, x.repartition(3)))
    assert a.landmarks.shape[0] == 4 and np.allclose(np.abs(a.landmarks), np.abs(b.landmarks), atol=1e-6)
    sample = representation.learn_representation(x, d=4, gamma=5.0, k=3, rows=10, max_iter=3, method="random")
    assert not np.allclose(a.landmarks, sample.landmarks)


def test_large_dictionaries_do_not_sum_gram_matrices():
    assert kshape.refinement(100, 128) == "gram" and kshape.refinement(1000, 1000) == "fd"


def test_tests_of_ranks(spark):
    rows = [(f"s{i}", m, float(v)) for i in range(20) for m, v in (("a", 3 + i % 2), ("b", 2), ("c", 1))]
    got = {r.method: r for r in measures.tested_ranks(spark.createDataFrame(rows, "dataset string, method string, score double")).collect()}
    assert [got[m].avg_rank for m in "abc"] == [1, 2, 3] and got["a"].chi2 == pytest.approx(40) and got["a"].cd == pytest.approx(2.343 * (12 / 120) ** 0.5)
    assert [got[m].clique_to for m in "abc"] == [1, 2, 3]
