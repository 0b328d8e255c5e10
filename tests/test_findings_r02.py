"""Findings of round 2: each test failed before its change."""

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from kernrep import methods
from kernrep.functions import elastic
from kernrep.functions.kernels import Kernel
from kernrep.operators import landmarks, learned, pairs, reductions, representation, search, series, tuner, visual
from kernrep.sources.walks import walks


@pytest.fixture(scope="module")
def copied(spark):
    """20 series, the first 8 of them three times, one copy off by the noise of another order of sums."""
    x = series.znormalize(walks(spark, 20, 30, seed=6, partitions=2)).select("series_id", "values")
    more = x.where("series_id < 8").withColumn("series_id", F.col("series_id") + 100)
    off = more.select(F.col("series_id") + 100, F.transform("values", lambda v: v * (1 + 2.3e-16)))
    return x.unionAll(more).unionAll(off).withColumn("label", F.lit(0)).cache()


@pytest.fixture(scope="module")
def plain(copied):
    p = copied.orderBy("series_id").toPandas()
    return p["series_id"].to_numpy(), np.array(p["values"].tolist())


def test_copies_are_compared_once(spark, copied, plain, tmp_path):
    """A task notes the pairs that it compares: those of 20 classes, not of 36 rows, and each once."""
    ids, v = plain

    def noted(a, i, b, j):
        (tmp_path / f"{np.random.default_rng().integers(1 << 60)}").write_text(str(len(i)))
        return elastic.some_pairs(elastic.dtw, a, i, b, j)

    got = {(r.i, r.j): r.sim for r in pairs.class_pairs(copied, noted).collect()}
    want = elastic.all_pairs(elastic.dtw, v, v)
    assert len(got) == 36 * 35 // 2
    assert all(got[int(a), int(b)] == pytest.approx(want[k, n], abs=1e-9) for k, a in enumerate(ids) for n, b in enumerate(ids) if a < b)
    assert sum(int(p.read_text()) for p in tmp_path.iterdir()) == 20 * 21 // 2


def test_means_count_copies(copied, plain):
    ids, v = plain
    got = {r.series_id: r["mean"] for r in pairs.class_means(copied, lambda a, i, b, j: elastic.some_pairs(elastic.msm, a, i, b, j)).collect()}
    want = elastic.all_pairs(elastic.msm, v, v).mean(1)
    assert len(got) == 36 and np.allclose([got[int(i)] for i in ids], want)


def test_alignment_without_logarithms():
    """Far series, whose kernel is too small for plain sums, and near ones."""
    rng = np.random.default_rng(1)
    x = rng.standard_normal((6, 30)) * np.array([1, 1, 1, 60, 60, 1])[:, None]
    y = rng.standard_normal((6, 30))
    assert np.allclose(elastic.ga_log(x, y, 1.0), elastic._ga_by_logs(x, y, 1.0), rtol=1e-12, atol=1e-9)


def test_selected_coefficients_of_a_table_with_an_empty_partition(spark, copied):
    halves = copied.repartition(2).where("series_id < 0").unionAll(copied.coalesce(1))
    assert reductions.dft_select(halves, 5).count() == 36


def test_sums_over_all_pairs(copied, plain):
    """Ordered pairs of all rows, copies included, of a table of any size; the measure isn't symmetric unless said."""
    ids, v = plain
    lean = lambda a, b, at: [a[:, :1] ** 2 * b[at][:, 1][None], a @ b[at].T]
    n, got = pairs.tile_sums(copied, lean)
    assert n == 36 and np.allclose(got, [(v[:, :1] ** 2 * v[:, 1][None]).sum(), (v @ v.T).sum()])
    assert np.allclose(pairs.tile_sums(copied, lambda a, b, at: [np.exp(a @ b[at].T / 30)], symmetric=True)[1], np.exp(v @ v.T / 30).sum())


@pytest.mark.parametrize("name", ["lb_violation_dft", "lb_violation_paa", "lb_violation_keogh"])
def test_bounds_of_more_than_3000_series(spark, monkeypatch, name):
    few = walks(spark, 40, 83, seed=2, partitions=2).select((F.col("series_id")).alias("series_id"), "values")
    many = series.znormalize(few).crossJoin(spark.range(80).select((F.col("id") * 1000).alias("k"))).select((F.col("series_id") + F.col("k")).alias("series_id"), "values")
    monkeypatch.setattr(methods, "z", lambda *a: many)
    assert [tuple(r) for r in methods.QUERIES[name](spark, "").collect()] == [(3200 * 3200, 0)]


def test_bounds_of_the_representation_take_any_number_of_series(spark, copied, monkeypatch):
    """No series comes to the driver as a whole table."""
    monkeypatch.setattr(methods, "z", lambda *a: copied)
    monkeypatch.setattr(methods, "bounded", lambda *a, **k: pytest.fail("bounded"))
    plain, residual = methods.QUERIES["bound_tightness"](spark, "").first()
    assert 0 < plain <= residual < 1.1
    for name in ("rep_lower_bound_violations", "rep_residual_bound_violations"):
        assert tuple(methods.QUERIES[name](spark, "").first()) == (36 * 36, 0)


def test_leave_one_out_takes_any_number_of_series(spark, plain, copied, monkeypatch):
    ids, v = plain
    label = F.when(F.col("series_id") % 3 == 0, 0).otherwise(1)
    monkeypatch.setattr(methods, "z", lambda *a: copied.withColumn("label", label))
    monkeypatch.setattr(methods, "bounded", lambda *a, **k: pytest.fail("bounded"))
    k = np.round(Kernel("shift", {"gamma": methods.GAMMA}).gram(v), 9)
    want = tuner.loo_accuracy(k, np.where(ids % 3 == 0, 0, 1))
    assert tuple(methods.QUERIES["gamma_loo"](spark, "").first()) == (methods.GAMMA, pytest.approx(want, abs=1e-6))


@pytest.mark.parametrize("center", [False, True])
def test_exact_map_takes_copies_besides(copied, plain, center):
    """36 rows of 20 different series: the bound is on the latter, the map that of all rows."""
    ids, v = plain
    kernel = Kernel("rbf", {"sigma": 5.0})
    got = {r.series_id: r.z for r in visual.kpca(copied, kernel, q=4, center=center, most=20).collect()}
    want = visual.kpca_block(kernel.gram(v), q=4, center=center)
    g = np.array([got[int(i)] for i in ids])
    assert len(got) == 36 and np.allclose(g @ g.T, want @ want.T, atol=1e-8)


def test_pruning_power_goes_by_runs_of_queries(spark, copied, plain, monkeypatch):
    ids, v = plain
    monkeypatch.setattr(methods, "z", lambda *a: copied)
    monkeypatch.setattr(methods, "bounded", lambda *a, **k: pytest.fail("bounded"))
    monkeypatch.setattr(pairs, "runs", lambda x, most, real=pairs.runs: real(x, min(most, 2)))
    q = ids % 10 == 0
    code = reductions.dft(v, 10)
    d, low = np.sqrt(((v[q][:, None] - v[None]) ** 2).sum(2)), np.sqrt(((code[q][:, None] - code[None]) ** 2).sum(2))
    other = ids[q][:, None] != ids[None]
    best = np.round(np.where(other, d, np.inf).min(1), 9)
    want = (other & (np.round(low, 9) > best[:, None] + 1e-9)).sum() / other.sum()
    assert tuple(methods.QUERIES["pruning_power_dft"](spark, "").first()) == (pytest.approx(want, abs=1e-6), other.sum())


def test_encoder_learns_from_all_rows_in_the_cluster(copied, plain):
    """The steps over the table are those over its rows in one block; nothing limits their number."""
    ids, v = plain
    net = learned.ConvEncoder(6, epochs=4).fit_rows(copied.withColumn("label", (F.col("series_id") % 3).cast("int")), block=5, tasks=3)
    want = learned.ConvEncoder(6, epochs=4).fit(v, ids % 3)
    assert all(np.allclose(getattr(net, k), getattr(want, k), atol=1e-8) for k in ("conv", "bias", "att", "out", "off"))


def test_search_bounds_few_pairs_at_a_time(spark, copied, monkeypatch):
    """A task's temporaries are bounded by pairs, not by the rows of a batch; the results are those of one batch."""
    model = representation.learn_representation(copied, d=15, gamma=5.0, method="random", k=6)
    knn, near = (lambda: sorted(map(tuple, search.knn(copied, copied, model, 2).drop("verified").collect()))), (lambda: sorted(map(tuple, search.range_search(copied, copied, model, 0.7).collect())))
    want = knn(), near()
    monkeypatch.setattr(search, "TILE", 100)
    assert [len(b) for b in search._tiles([pa.RecordBatch.from_pydict({"a": list(range(7))})], 36)] == [2, 2, 2, 1]
    assert (knn(), near()) == want and len(want[0]) == 72


def test_hours_of_the_stateful_series_are_those_of_its_sql(spark):
    """Seconds are rounded there; the last half second of an hour was counted to it here."""
    import duckdb

    from kernrep.streaming import events

    times = ["2024-01-05 10:59:59.400000", "2024-01-05 10:59:59.600000", "2024-01-05 10:59:59.500001", "2024-01-05 11:00:00.000000"]
    got = [r[0] for r in spark.createDataFrame([(k, t) for k, t in enumerate(times)], "k int, t string").orderBy("k").select(events._hour(F.col("t").cast("timestamp"))).collect()]
    assert got == [duckdb.execute(f"SELECT epoch(TIMESTAMP '{t}')::BIGINT // 3600").fetchall()[0][0] for t in times] and got[1] == got[0] + 1


def test_power_iteration_is_on_the_given_table(spark):
    """The last step is the table's main direction; made-up numbers gave (1, 1)-like ones whatever the table."""
    from kernrep import surface

    last = max(surface.QUERIES["cte_recursive_power"](spark, "/root/testdata/sf0.001").collect())
    p = spark.read.parquet("/root/testdata/sf0.001/lineitem.parquet").select("l_quantity", "l_linenumber").toPandas().to_numpy().astype(float)
    v = np.linalg.eigh(p.T @ p)[1][:, -1]
    assert last[0] == 30 and np.allclose(last[1:], v / v[0], atol=1e-8)


def test_critical_difference_counts_the_table(spark, monkeypatch):
    rows = spark.createDataFrame([(d, m, 1.0) for d in "abcde" for m in "xyz"], "dataset string, method string, score double")
    monkeypatch.setattr(methods, "results", lambda *a: rows)
    assert tuple(methods.QUERIES["nemenyi_cd"](spark, "").first()) == (3, 5, round(2.343 * np.sqrt(12 / 30), 6))


def test_energy_curve_is_of_the_given_table(spark, tmp_path):
    """Vectors of other signs turn both walks round and keep the correlations; one walk turned round turns them, too."""
    from kernrep import workloads

    spark.read.parquet("/root/testdata/sf0.001/embeddings.parquet").withColumn("embedding", F.when(F.col("vec_id") < 16, F.transform("embedding", lambda q: -q)).otherwise(F.col("embedding"))).write.parquet(str(tmp_path / "embeddings.parquet"))
    a, b = (workloads.QUERIES["w02_energy_curve"](spark, d).orderBy("lag").toPandas() for d in ("/root/testdata/sf0.001", str(tmp_path)))
    assert len(a) == 2047 and np.allclose(a["exact"], -b["exact"]) and np.abs(a["exact"]).max() > 0.01


def test_correlations_at_all_lags_are_held_for_few_pairs(spark, copied, monkeypatch):
    """A task held 4096 rows with all rows of a run, whose lags are 64 numbers a pair."""
    seen = []
    real = methods.map_rows
    monkeypatch.setattr(methods, "map_rows", lambda *a, rows=4096, **k: seen.append(rows) or real(*a, rows=rows, **k))
    monkeypatch.setattr(methods, "z", lambda *a: copied)
    assert methods.QUERIES["ncc_lags"](spark, "").count() == 59 * 36 * 37 // 2
    assert seen and max(seen) * 36 <= 1 << 15


@pytest.mark.parametrize("flat", [[3, 7, 11], range(12)])
def test_constant_series_are_given_to_the_landmark_of_the_sql(spark, tmp_path, flat):
    """A day whose events are all worth 0 has no correlation with anything; neither has anything with a landmark that is one."""
    import duckdb

    from kernrep import streams

    rows = [(n, f"2024-01-0{1 + n % 3} {(5 * n) % 24:02d}:10:00", n % 40, "view", 0.0 if n % 40 in flat else 1.0 + n * n % 17) for n in range(160)]
    spark.createDataFrame(rows, "event_id long, ts string, user_id long, event_type string, value double").withColumn("ts", F.col("ts").cast("timestamp_ntz")).write.parquet(str(tmp_path / "events.parquet"))
    db = duckdb.connect()
    db.execute(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet/*.parquet'")
    want = db.execute(streams.SQL["stream_nearest_landmark"]).fetchall()
    assert sorted(map(tuple, streams.QUERIES["stream_nearest_landmark"](spark, str(tmp_path)).collect())) == sorted(want)


@pytest.mark.parametrize("name", ["dtw", "ddtw", "wdtw", "erp", "msm", "twe"])
def test_sweeps_overwrite_three_diagonals(name, monkeypatch):
    """A sweep filled a new array a diagonal (58 here), as long as the whole side."""
    made, full = [], np.full
    monkeypatch.setattr(np, "full", lambda shape, *a, **k: made.append(shape) or full(shape, *a, **k))
    x = np.random.default_rng(3).standard_normal((5, 30))
    got = getattr(elastic, name)(x[:, :28] if name in ("erp", "msm", "twe") else x, x[::-1])
    assert len(made) <= 5 and (got > 0).sum() >= 4


def test_edit_distance_of_near_series_is_not_lost_to_rounding():
    """The gain against leaving all points out is nearly all there is: such pairs are swept by costs; with any gap value and window."""
    rng = np.random.default_rng(4)
    x = rng.standard_normal((6, 20))
    y = x + np.array([0, 1e-9, 1e-6, 1e-3, 0.1, 1])[:, None] * rng.standard_normal((6, 20))
    for gap, window in ((0.0, None), (0.4, None), (0.0, 0.1)):
        got = elastic.erp(x, y, gap, window)
        assert got[0] == 0 and np.allclose(got, np.sqrt(elastic._erp_costs(x - gap, y - gap, window)), rtol=1e-8, atol=0)


def test_url_rules_see_whole_urls(spark):
    """Bad is what a url's ninth segment or its host's first of eight labels says; both were beyond the tokens that counted."""
    from kernrep.llm import url_rules

    path = "/a/b/c/d/e/f/g/h/"
    rows = [(i, f"http://{'evil' if i % 5 == 0 else 'fair'}.b.c.d.e.f.example.org{path}{'spam' if i % 7 == 0 else 'ham'}/i/{'/'.join(f'q{chr(97 + k)}' for k in range(i % 20))}") for i in range(400)]
    df = spark.createDataFrame(rows, "page_id long, url string")
    labels = spark.createDataFrame([(i, i % 5 == 0 or i % 7 == 0) for i, _ in rows], "id long, bad boolean")
    mined = url_rules.mine(url_rules.parsed(df, "page_id", "url"), labels, 0.002, 0.6, 20)
    assert {("h:evil",), ("p:spam",)} <= {tuple(r["items"]) for r in mined.collect()}
    got = {r.page_id: r.verdict for r in url_rules.judge(df, labels, []).collect()}
    assert got == {i: "block" if i % 5 == 0 or i % 7 == 0 else "allow" for i, _ in rows}


def test_leverage_takes_any_number_of_series(spark, copied, plain, monkeypatch):
    """Without the Gram matrix, copies sharing their score; the query refused more rows than its bound."""
    ids, v = plain
    kernel = Kernel("shift", {"gamma": methods.GAMMA})
    want = landmarks.leverage(kernel.gram(v), 3)
    members, at, s = landmarks.leverage_rows(copied, kernel, 3, width=4)
    got = {r.series_id: s[np.searchsorted(at, r.class_id)] for r in members.collect()}
    assert len(at) == 20 and np.allclose([got[int(i)] for i in ids], want, atol=1e-6)
    monkeypatch.setattr(methods, "z", lambda *a: series.znormalize(walks(spark, 2600, 24, seed=6, partitions=4)))
    monkeypatch.setattr(landmarks, "leverage", lambda *a: pytest.fail("a whole Gram matrix"))
    assert tuple(methods.QUERIES["leverage_sum"](spark, "").first()) == (20, 20.0)


def test_keogh_bound_holds_a_number_a_pair():
    """Temporaries had a number a pair and point; the values are those of the definition."""
    import tracemalloc

    rng = np.random.default_rng(5)
    q, c = rng.standard_normal((40, 200)), rng.standard_normal((500, 200))
    u = np.array([[r[max(0, p - 10) : p + 11].max() for p in range(200)] for r in q])
    low = np.array([[r[max(0, p - 10) : p + 11].min() for p in range(200)] for r in q])
    tracemalloc.start()
    got = methods.keogh_block(q, c, 0.05)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert np.allclose(got, np.sqrt((np.maximum(c[None] - u[:, None], 0) ** 2 + np.maximum(low[:, None] - c[None], 0) ** 2).sum(2)))
    assert peak < 40 * 500 * 200 * 8 / 4


@pytest.mark.parametrize("name", ["erp", "msm"])
def test_quick_sweep(name, monkeypatch):
    """no cell goes through the slow sweep, runs of one form share their arrays, lengths may differ; values are those of a plain table."""

    def slow(*a):
        raise AssertionError("slow sweep")

    def split(new, old, other):
        return 0.5 + (0.0 if min(old, other) <= new <= max(old, other) else min(abs(new - old), abs(new - other)))

    def plain(x, y):
        d = np.full((len(x) + 1, len(y) + 1), np.inf)
        d[0, 0] = 0
        if name == "erp":
            d[:, 0], d[0] = np.cumsum([0, *x**2]), np.cumsum([0, *y**2])
        for i in range(1, len(x) + 1):
            for j in range(1, len(y) + 1):
                a, b = x[i - 1], y[j - 1]
                if name == "erp":
                    d[i, j] = min(d[i - 1, j - 1] + (a - b) ** 2, d[i - 1, j] + a * a, d[i, j - 1] + b * b)
                else:
                    up = d[i - 1, j] + split(a, x[i - 2], b) if i > 1 else np.inf
                    left = d[i, j - 1] + split(b, y[j - 2], a) if j > 1 else np.inf
                    d[i, j] = min(d[i - 1, j - 1] + abs(a - b), up, left)
        return d[-1, -1] ** (0.5 if name == "erp" else 1)

    monkeypatch.setattr(elastic, "_sweep", slow)
    rng = np.random.default_rng(3)
    for m, n in ((1, 1), (1, 5), (6, 1), (12, 12), (12, 7), (8, 12)):
        for _ in range(2):
            x, y = rng.standard_normal((9, m)).round(1), rng.standard_normal((9, n)) * 2
            if m == n:
                y[4] = x[4]
            assert np.allclose(getattr(elastic, name)(x, y), [plain(a, b) for a, b in zip(x, y)], rtol=1e-12, atol=1e-12)


def test_usual_words_are_hashed_by_arrays_as_by_the_library(monkeypatch):
    import pyarrow as pa
    import xxhash

    from kernrep.llm import line_dedup

    rng, one, asked = np.random.default_rng(4), xxhash.xxh3_128_digest, []
    words = [rng.bytes(n) for n in range(40) for _ in range(20)] + [b"\x00" * n for n in range(20)] + [b"\xff" * n for n in range(20)]
    rng.shuffle(words)
    monkeypatch.setattr(line_dedup.xxhash, "xxh3_128_digest", lambda w: asked.append(w) or one(w))
    for some in (pa.array(words, pa.binary()), pa.array(words, pa.large_binary()).slice(7, 500), pa.array([b"abcd"]), pa.array([b"", b"abc"]), pa.array([], pa.string())):
        asked.clear()
        found = [int(a) | int(b) << 64 for a, b in line_dedup._xxh3(some)]
        assert all(not 4 <= len(w) <= 16 for w in asked)
        assert found == [int.from_bytes(one(w)) for w in some.to_pylist()]
    lines = pa.array([" some words of usual length, some twice ", "", "  "])
    asked.clear()
    of, codes, *_ = line_dedup._coded(lines)
    assert of.tolist() == [0] * 7 and len(set(codes.tolist())) == 6 and set(asked) <= {b"", b"of"}
