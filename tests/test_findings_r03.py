"""Findings of round 3: each test failed before its change."""

import numpy as np
import pytest

from kernrep import methods
from kernrep.functions import elastic, spectral
from kernrep.functions.kernels import Kernel
from kernrep.operators import pairs, series, visual
from kernrep.sources.walks import walks


def test_mixing_leaves_no_document_out(spark):
    """the pipeline's mixture left 2 % of the tokens; ids and rows that repeat or are null and texts without tokens stay, too."""
    import corpus_pipeline as cp

    rows = [(None if n % 11 == 0 else n % 90, " ".join(["w"] * (n % 13)), ("en", "fr", None)[n % 3], f"src{n % 7}", n) for n in range(300)]
    docs = spark.createDataFrame([*rows, *rows[:20]], "doc_id long, text string, lang string, source string, n_chars long")
    got = cp.mixing_stage(spark, docs, "")
    assert sorted(map(repr, got.collect())) == sorted(map(repr, docs.collect()))


def test_pairs_are_not_broadcast(spark):
    """Spark judged the pairs by the size of the series they are of and collected them on the driver."""
    x = series.znormalize(walks(spark, 40, 30, seed=6, partitions=2)).select("series_id", "values")
    found = pairs.class_pairs(x, lambda a, i, b, j: elastic.some_pairs(elastic.dtw, a, i, b, j))
    lines = found._jdf.queryExecution().executedPlan().toString().split("\n")
    depth = [len(s) - len(s.lstrip(" :+-")) for s in lines]
    below = [s for n, t in enumerate(lines) if "BroadcastExchange" in t for s, d in zip(lines[n + 1 :], depth[n + 1 :]) if min(depth[n + 1 : lines.index(s, n + 1) + 1]) > depth[n]]
    assert any("MapInArrow" in s for s in lines) and below and not any("MapInArrow" in s for s in below)
    assert found.count() == 40 * 39 // 2


def test_lags_of_pairs_are_products_over_many_tasks(spark, monkeypatch):
    """all ordered pairs went through transforms and rows of arrays in as many tasks as the view had partitions, here one."""
    x = series.znormalize(walks(spark, 40, 30, seed=6, partitions=1))
    monkeypatch.setattr(methods, "z", lambda *a: x)
    monkeypatch.setattr(spectral, "ncc", None)
    got = methods.QUERIES["ncc_lags"](spark, "")
    assert got.rdd.getNumPartitions() > 1
    rows = got.toPandas().sort_values(["i", "j", "lag"])
    p = x.orderBy("series_id").toPandas()
    v = np.array(p["values"].tolist())
    want = [np.correlate(a, b, "full") / np.linalg.norm(a) / np.linalg.norm(b) for n, a in enumerate(v) for b in v[n:]]
    assert len(rows) == 40 * 41 // 2 * 59 and np.allclose(rows["ncc"], np.concatenate(want), atol=1e-6)
    assert rows["lag"].tolist() == list(range(-29, 30)) * (40 * 41 // 2)
    assert spectral.rounded(np.array([0.25, -0.25, 0.0625, -1e-9]), 1).tolist() == [0.3, -0.3, 0.1, 0.0]


@pytest.mark.parametrize("lags", ["pow2", "linear", "cyclic"])
@pytest.mark.parametrize("shape", [(3, 50), (50, 3), (40, 40), (40, 0), (0, 40)])
def test_kernels_of_short_series_need_no_transform_a_pair(lags, shape, monkeypatch):
    """F4, F6, F8: each pair had a transform, and all correlations of a block went through memory ten times."""
    rng = np.random.default_rng(2)
    a, b = (spectral.spectra(np.vstack([np.zeros((1, 30)), rng.standard_normal((n, 30))])[:n], lags) for n in shape)
    gammas = np.array([1.0, 5.0])
    want = np.array([np.exp(g * (spectral.ncc(a, b) - 1)).sum(2) for g in gammas]) if 0 not in shape else np.zeros((2, *shape))
    monkeypatch.setattr(spectral, "ncc", None if 0 not in shape else spectral.ncc)
    assert np.allclose(spectral.raw_kernel(a, b, gammas), want, rtol=1e-12)


def test_leave_one_out_goes_over_many_tasks(spark, monkeypatch):
    """a table in one file was one task's."""
    x = series.znormalize(walks(spark, 40, 64, seed=6, partitions=1)).selectExpr("series_id", "values", "int(series_id % 3) AS label")
    monkeypatch.setattr(methods, "z", lambda *a: x)
    seen = []
    monkeypatch.setattr(methods.pairs, "nn1", lambda a, *r, real=pairs.nn1: seen.append(a.rdd.getNumPartitions()) or real(a, *r))
    assert methods.QUERIES["gamma_loo"](spark, "").first()["gamma"] == methods.GAMMA and seen[0] > 1


@pytest.mark.parametrize("center", [False, True])
def test_exact_map_in_one_task(spark, center, monkeypatch):
    """over 3,000 different series were refused; beyond what the driver takes the map is one task's, the same and with copies."""
    x = series.znormalize(walks(spark, 30, 24, seed=6, partitions=3)).select("series_id", "values")
    x = x.unionAll(x.where("series_id < 9").selectExpr("series_id + 100", "values"))
    kernel = Kernel("rbf", {"sigma": 5.0})
    monkeypatch.setattr(visual, "ON_DRIVER", 29)
    p = x.orderBy("series_id").toPandas()
    want = visual.kpca_block(kernel.gram(np.array(p["values"].tolist())), q=4, center=center)
    got = {r.series_id: r.z for r in visual.kpca(x, kernel, q=4, center=center, most=30).collect()}
    g = np.array([got[i] for i in p["series_id"]])
    assert len(got) == 39 and np.allclose(g @ g.T, want @ want.T, atol=1e-8)
    with pytest.raises(ValueError):
        visual.kpca(x, kernel, most=29)


def test_exact_map_takes_more_than_3000_series(spark, monkeypatch):
    """the query's own bound."""
    monkeypatch.setattr(methods, "z", lambda *a: series.znormalize(walks(spark, 3001, 8, seed=6, partitions=4)).select("series_id", "values"))
    assert [tuple(r) for r in methods.QUERIES["kpca_exact"](spark, "").groupBy("own").count().collect()] == [(1.0, 3001)]
