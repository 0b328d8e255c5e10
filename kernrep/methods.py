"""Queries of the methods on series, each over a whole view; those that SQL can express have their DuckDB SQL beside them.

The SQL takes other ways than the engine: lag sums for spectra, recursion for warping, brute force for pruned search.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import elastic, spectral
from .functions.kernels import Kernel, check_gram
from .operators import classify, cluster, kshape, landmarks, learned, measures, pairs, reductions, representation, sampling, search, series, tuner, visual
from .operators.blocks import bounded, fold, map_rows, matrix
from .oracle_sql import elastic_sql, nearest_label_sql, wavelet_sql
from .session import fresh_path, stored
from .sources import views
from .sources.views import LENGTH, VIEW_SQL, view

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}

#: Most rows whose whole Gram matrix is taken for leverage scores.
LEVERAGE_ROWS = 2500
#: The fixed bandwidth of queries that don't tune it.
GAMMA = 5.0


def query(sql: str | None = None, name: str | None = None):
    def add(f):
        key = name or f.__name__
        QUERIES[key] = f
        if sql:
            SQL[key] = sql
        return f

    return add


def z(spark, sf, name: str) -> DataFrame:
    """A view, z-normalised in the JVM."""
    return series.znormalize(view(spark, sf, name))


def rnd(c, k: int = 6):
    return F.round(c, k) + 0.0


def digest(df: DataFrame, column: str = "values", k: int = 4) -> DataFrame:
    """(series_id, n, total, weighted): an array column as three numbers that any change of a point or place would move."""
    v = F.col(column)
    return df.select("series_id", F.size(v).cast("long").alias("n"), rnd(series.total(v), k).alias("total"), rnd(series.total(F.transform(v, lambda x, i: x * (i + 1))), k).alias("weighted"))


def digest_sql(inner: str, k: int = 4) -> str:
    return f"""SELECT series_id, len(v) AS n, round(list_sum(v), {k}) + 0.0 AS total, round(list_sum(list_transform(list_zip(v, range(1, len(v) + 1)), lambda q: q[1] * q[2])), {k}) + 0.0 AS weighted
      FROM (SELECT series_id, "values" AS v FROM ({inner}))"""


def z_sql(name: str) -> str:
    """SELECT series_id, x: a z-normalised view."""
    return f"""SELECT series_id, CASE WHEN sd <= 1e-12 * greatest(1.0, list_max(list_transform(v, lambda p: abs(p)))) THEN list_transform(v, lambda p: 0.0::DOUBLE) ELSE list_transform(v, lambda p: (p - mu) / sd) END AS x
      FROM (SELECT series_id, v, list_avg(v) AS mu, list_aggregate(v, 'stddev_pop') AS sd FROM (SELECT series_id, "values" AS v FROM ({VIEW_SQL[name]})))"""


def ncc_sql(a: str, b: str, m: int, lags: str = "pow2") -> str:
    """A list of correlations over all lags that overlap."""
    norm = f"sqrt(list_inner_product({a}, {a}) * list_inner_product({b}, {b}))"
    if lags == "cyclic":
        return f"list_transform(range(0, {m}), lambda s: list_inner_product({a}, list_concat({b}[{m} - s + 1:{m}], {b}[1:{m} - s])) / {norm})"
    return f"list_transform(range({-(m - 1)}, {m}), lambda s: (CASE WHEN s >= 0 THEN list_inner_product({a}[s + 1:{m}], {b}[1:{m} - s]) ELSE list_inner_product({a}[1:{m} + s], {b}[1 - s:{m}]) END) / {norm})"


def raw_sql(a: str, b: str, m: int, gamma: float, lags: str = "pow2") -> str:
    more = spectral.padded(m, lags) - (m if lags == "cyclic" else 2 * m - 1)
    return f"(list_sum(list_transform({ncc_sql(a, b, m, lags)}, lambda c: exp({gamma} * (c - 1)))) + {more} * exp(-{gamma}))"


def pairs_sql(name: str, sim: str, where: str = "a.series_id <= b.series_id", right: str | None = None) -> str:
    """(i, j, sim) for pairs of a view's z-normalised rows; sim is an expression on a.x and b.x. Self terms in a.k and b.k where {{self}} is used."""
    return f"WITH z AS MATERIALIZED ({z_sql(name)}), r AS MATERIALIZED ({right or 'SELECT * FROM z'}) SELECT a.series_id AS i, b.series_id AS j, {sim} AS sim FROM z a JOIN r b ON {where}"


def kernel_sql(name: str, gamma: float = GAMMA, lags: str = "pow2", where: str = "a.series_id <= b.series_id", right: str | None = None) -> str:
    m = LENGTH[name]
    own = raw_sql("x", "x", m, gamma, lags)
    return f"""WITH z AS MATERIALIZED (SELECT series_id, x, {own} AS k FROM ({z_sql(name)})), r AS MATERIALIZED ({right or 'SELECT * FROM z'})
      SELECT a.series_id AS i, b.series_id AS j, {raw_sql('a.x', 'b.x', m, gamma, lags)} / sqrt(a.k * b.k) AS sim FROM z a JOIN r b ON {where}"""


def ordered(df: DataFrame, k: int = 6) -> DataFrame:
    """Pairs with i <= j and a rounded similarity."""
    return df.where("i <= j").select("i", "j", rnd("sim", k).alias("sim"))


MD5_ORDER = "md5(series_id::VARCHAR), series_id"


def md5_landmarks(spark, sf, name: str, d: int) -> tuple[np.ndarray, np.ndarray]:
    t = z(spark, sf, name).orderBy(F.md5(F.col("series_id").cast("string")), "series_id").limit(d).select("series_id", "values").toArrow()
    return t.column(0).to_numpy(), matrix(t.column(1))


# building and preparing series

for _name in VIEW_SQL:
    query(digest_sql(VIEW_SQL[_name]), f"build_{_name}")(lambda spark, sf, n=_name: digest(view(spark, sf, n)))
for _name in ("emb", "part_month", "user_day"):
    query(digest_sql(f'SELECT series_id, x AS "values" FROM ({z_sql(_name)})'), f"znorm_{_name}")(lambda spark, sf, n=_name: digest(z(spark, sf, n)))
query(digest_sql(views.resample_sql(VIEW_SQL["conv_turns"], 16)), "resample_conv_turns")(lambda spark, sf: digest(series.resample(view(spark, sf, "conv_turns"), 16)))

_GAPS = "SELECT user_id, date_diff('day', DATE '2024-01-01', ts::DATE) AS day, max(value) AS v FROM events GROUP BY ALL"


def _gappy(spark, sf):
    e = views.table(spark, sf, "events").withColumn("day", F.date_diff(F.to_date("ts"), F.lit("2024-01-01").cast("date")))
    grid = e.select("user_id").distinct().select("user_id", F.explode(F.sequence(F.lit(0), F.lit(29))).alias("day"))
    return grid.join(e.groupBy("user_id", "day").agg(F.max("value").alias("v")), ["user_id", "day"], "left")


_GRID = f"SELECT user_id, day, v FROM (SELECT DISTINCT user_id FROM events) CROSS JOIN (SELECT unnest(range(0, 30)) AS day) LEFT JOIN ({_GAPS}) USING (user_id, day)"
_LAST = "last_value({0} IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY day ROWS UNBOUNDED PRECEDING)"
_NEXT = "first_value({0} IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY day ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING)"
_FILLED = {
    "zero": "coalesce(v, 0)",
    "locf": _LAST.format("v"),
    "linear": f"coalesce(v, {_LAST.format('v')} + ({_NEXT.format('v')} - {_LAST.format('v')}) * (day - {_LAST.format('CASE WHEN v IS NOT NULL THEN day END')}) / ({_NEXT.format('CASE WHEN v IS NOT NULL THEN day END')} - {_LAST.format('CASE WHEN v IS NOT NULL THEN day END')}), {_LAST.format('v')}, {_NEXT.format('v')})",
}
for _m, _e in _FILLED.items():
    query(f"SELECT user_id, day::BIGINT AS day, round({_e}, 6) AS v FROM ({_GRID})", f"fill_gaps_{_m}")(lambda spark, sf, m=_m: series.fill_gaps(_gappy(spark, sf), "user_id", "day", "v", m).select("user_id", F.col("day").cast("long").alias("day"), F.round("v", 6).alias("v")))

# spectra

_POWER = """SELECT series_id, b, pow(list_sum(list_transform(range(0, {m}), lambda p: x[p + 1] * cos(2 * pi() * b * p / {L}.0))), 2) + pow(list_sum(list_transform(range(0, {m}), lambda p: x[p + 1] * sin(2 * pi() * b * p / {L}.0))), 2) AS w
  FROM ({z}) CROSS JOIN (SELECT unnest(range(0, {half})) AS b)"""


def power_sql(name: str) -> str:
    length = spectral.padded(LENGTH[name])
    return _POWER.format(m=LENGTH[name], L=length, half=length // 2 + 1, z=z_sql(name))


@query(f"SELECT series_id, b AS bin, round(w, 4) + 0.0 AS power FROM ({power_sql('walk')})")
def spectrum_power(spark, sf):
    p = map_rows(z(spark, sf, "walk"), lambda v: {"w": np.abs(spectral.spectra(v).f) ** 2}, {"w": "array<double>"})
    return p.select("series_id", F.posexplode("w").alias("bin", "power")).select("series_id", F.col("bin").cast("long").alias("bin"), rnd("power", 4).alias("power"))


def _energy_sql(name: str, e: float) -> str:
    length = spectral.padded(LENGTH[name])
    return f"""WITH p AS ({power_sql(name)}), c AS (SELECT series_id, b, sum(w) OVER (PARTITION BY series_id ORDER BY b) AS upto,
      sum(CASE WHEN b IN (0, {length // 2}) THEN w ELSE 2 * w END) OVER (PARTITION BY series_id) AS every FROM p)
      SELECT series_id, coalesce(min(b) FILTER (upto >= ({e} / 2 - 1e-12) * every), {length // 2}) + 1 AS bins FROM c GROUP BY series_id"""


for _n, _e in (("walk", 0.9), ("walk", 0.99), ("planted", 0.9)):
    query(_energy_sql(_n, _e), f"energy_bins_{_n}_{int(_e * 100)}")(lambda spark, sf, n=_n, e=_e: map_rows(z(spark, sf, n), lambda v: {"bins": spectral.spectra(v, energy=e).bins}, {"bins": "long"}))


@query(f"WITH b AS ({_energy_sql('walk', 0.99)}) SELECT round(1 - avg(bins) / 65.0, 6) AS reduction FROM b")
def coefficient_reduction(spark, sf):
    return QUERIES["energy_bins_walk_99"](spark, sf).agg(F.round(1 - F.avg("bins") / 65.0, 6).alias("reduction"))


# correlation, distances and kernels on all pairs of a view


@query(f"SELECT i, j, lag, round(c, 6) + 0.0 AS ncc FROM (SELECT i, j, unnest(range(-29, 30)) AS lag, unnest(sim) AS c FROM ({pairs_sql('user_month', ncc_sql('a.x', 'b.x', 30))}))")
def ncc_lags(spark, sf):
    # the view comes in few partitions, which would be as many tasks
    x = z(spark, sf, "user_month").repartition(pairs.TASKS, "series_id")

    def part(ids, block):
        shared = spark.sparkContext.broadcast((ids, spectral.unit(block).T.copy()))
        units = map_rows(x, lambda v: {"u": spectral.unit(v)}, {"u": "array<double>"}, rows=max(1, (pairs.TILE >> 1) // len(ids)))

        def run(batches):
            to, other = shared.value
            for b in batches:
                # a series at a time: all its pairs i <= j at all lags are one product, rounded as the SQL does
                for i, u in zip(b.column(0).to_numpy(), matrix(b.column(1))):
                    j = to[np.searchsorted(to, i) :]
                    if len(j):
                        m = len(u)
                        c = spectral.lagged(u) @ other[:, len(to) - len(j) :]
                        lag = np.repeat(np.arange(-(m - 1), m), len(j))
                        yield pa.RecordBatch.from_arrays([pa.array(np.full(c.size, i)), pa.array(np.tile(j, len(c))), pa.array(lag), pa.array(spectral.rounded(c, 6).ravel())], names=["i", "j", "lag", "ncc"])

        return units.mapInArrow(run, "i long, j long, lag long, ncc double")

    return pairs.in_runs(x, part)


def _sbd_sql(name: str, where: str = "a.series_id <= b.series_id", right: str | None = None) -> str:
    m = LENGTH[name]
    c = f"list_transform({ncc_sql('a.x', 'b.x', m)}, lambda q: round(q, 9))"
    return f"""SELECT i, j, 1 - list_max(sim) AS dist, list_position(sim, list_max(sim)) - {m} AS lag FROM ({pairs_sql(name, c, where, right)})"""


def _sbd(v: np.ndarray, block: np.ndarray) -> dict:
    d, lag = spectral.shape_distance(spectral.spectra(v), spectral.spectra(block))
    return {"d": d, "l": lag.astype(float)}


@query(f"SELECT i, j, round(dist, 6) + 0.0 AS dist, lag FROM ({_sbd_sql('supp_month')})")
def sbd_pairs(spark, sf):
    x = z(spark, sf, "supp_month")

    def part(ids, block):
        known = spark.createDataFrame([(k, int(q)) for k, q in enumerate(ids)], "at int, j long")
        rows = map_rows(x, lambda v: _sbd(v, block), {"d": "array<double>", "l": "array<double>"})
        far = rows.select(F.col("series_id").alias("i"), F.posexplode(F.arrays_zip("d", "l")).alias("at", "q")).join(F.broadcast(known), "at")
        return far.where("i <= j").select("i", "j", rnd("q.d").alias("dist"), F.col("q.l").cast("long").alias("lag"))

    return pairs.in_runs(x, part)


def kernel_pairs(spark, sf, name: str, kernel: Kernel) -> DataFrame:
    x = z(spark, sf, name)
    return ordered(pairs.block_similarity(x, x, kernel))


def _rounded(sql: str, k: int = 6) -> str:
    return f"SELECT i, j, round(sim, {k}) + 0.0 AS sim FROM ({sql})"


query(_rounded(kernel_sql("emb")), "shift_kernel_pairs")(lambda spark, sf: kernel_pairs(spark, sf, "emb", Kernel("shift", {"gamma": GAMMA})))
query(_rounded(kernel_sql("planted", lags="linear")), "shift_kernel_linear")(lambda spark, sf: kernel_pairs(spark, sf, "planted", Kernel("shift", {"gamma": GAMMA, "lags": "linear"})))
query(_rounded(kernel_sql("walk", lags="cyclic")), "shift_kernel_cyclic")(lambda spark, sf: kernel_pairs(spark, sf, "walk", Kernel("shift", {"gamma": GAMMA, "lags": "cyclic"})))
query(_rounded(kernel_sql("cust_month", 10.0, where="a.series_id = b.series_id - 1")), "shift_kernel_neighbours")(lambda spark, sf: _neighbours(spark, sf))
query(_rounded(pairs_sql("emb", "exp(-list_sum(list_transform(list_zip(a.x, b.x), lambda q: pow(q[1] - q[2], 2))) / (2 * 64))")), "rbf_pairs")(lambda spark, sf: kernel_pairs(spark, sf, "emb", Kernel("rbf", {"sigma": 8.0})))
query(_rounded(pairs_sql("emb", "list_inner_product(a.x, b.x)")), "linear_pairs")(lambda spark, sf: kernel_pairs(spark, sf, "emb", Kernel("linear")))
query(_rounded(pairs_sql("emb", "pow(list_inner_product(a.x, b.x) / 64 + 1, 2)")), "polynomial_pairs")(lambda spark, sf: kernel_pairs(spark, sf, "emb", Kernel("polynomial", {"degree": 2, "offset": 1.0})))


def _neighbours(spark, sf):
    """The kernel of each customer's series with the next one's: pairs that stand in one row, by the SQL function."""
    from .functions import sql as sqlfuncs

    sqlfuncs.register(spark)
    x = z(spark, sf, "cust_month").select("series_id", "values")
    j = x.join(x.select((F.col("series_id") - 1).alias("series_id"), F.col("values").alias("next")), "series_id")
    j.createOrReplaceTempView("kernrep_next")
    return spark.sql("SELECT series_id AS i, series_id + 1 AS j, round(ts_shift_kernel(values, next, 10D, 1D), 6) + 0.0 AS sim FROM kernrep_next")


@query(f"SELECT i, j, round({raw_sql('ax', 'bx', 83, GAMMA)}, 5) AS sim FROM (SELECT i, j, sim[1] AS ax, sim[2] AS bx FROM ({pairs_sql('supp_month', '[a.x, b.x]')}))")
def shift_kernel_raw(spark, sf):
    """Not normalised, in the form that leaves e to the gamma out."""
    x = z(spark, sf, "supp_month")

    def part(ids, block):
        s = spectral.spectra(block)
        rows = map_rows(x, lambda v: {"s": spectral.raw_kernel(spectral.spectra(v), s, np.array([GAMMA]))[0]}, {"s": "array<double>"})
        known = spark.createDataFrame([(k, int(q)) for k, q in enumerate(ids)], "at int, j long")
        return rows.select(F.col("series_id").alias("i"), F.posexplode("s").alias("at", "sim")).join(F.broadcast(known), "at").where("i <= j").select("i", "j", F.round("sim", 5).alias("sim"))

    return pairs.in_runs(x, part)


def _cut_sql() -> str:
    """The kernel on spectra cut at 90 % of the power, by explicit inverse transforms."""
    half = lambda f: f"list_transform(range(0, 33), lambda b: list_sum(list_transform(range(0, 30), lambda p: x[p + 1] * {f}(2 * pi() * b * p / 64.0))))"
    corr = """list_transform(range(0, 64), lambda s: list_sum(list_transform(range(0, least(a.q, b.q)), lambda k: (CASE WHEN k IN (0, 32) THEN 1 ELSE 2 END) *
      ((a.re[k + 1] * b.re[k + 1] + a.im[k + 1] * b.im[k + 1]) * cos(2 * pi() * k * s / 64.0) + (a.im[k + 1] * b.re[k + 1] - a.re[k + 1] * b.im[k + 1]) * sin(2 * pi() * k * s / 64.0)))) / 64 / (a.n * b.n))"""
    total = f"list_sum(list_transform({corr}, lambda c: exp({GAMMA} * (c - 1))))"
    return f"""WITH z AS ({z_sql('user_month')}), e AS ({_energy_sql('user_month', 0.9)}),
      s AS MATERIALIZED (SELECT series_id, {half('cos')} AS re, list_transform({half('sin')}, lambda v: -v) AS im, sqrt(list_inner_product(x, x)) AS n, bins AS q FROM z JOIN e USING (series_id)),
      t AS MATERIALIZED (SELECT a.*, {total} AS k FROM s a JOIN s b USING (series_id))
      SELECT a.series_id AS i, b.series_id AS j, round({total} / sqrt(a.k * b.k), 6) AS sim FROM t a JOIN t b ON a.series_id <= b.series_id"""


query(_cut_sql(), "shift_kernel_energy90")(lambda spark, sf: kernel_pairs(spark, sf, "user_month", Kernel("shift", {"gamma": GAMMA, "energy": 0.9})))


@query(f"SELECT i, j, round(sqrt(greatest(2 - 2 * sim, 0)), 5) AS dist, round(greatest(2 - 2 * sim, 0), 6) + 0.0 AS squared FROM ({kernel_sql('supp_month')})")
def kernel_distance_pairs(spark, sf):
    x = z(spark, sf, "supp_month")
    s = pairs.block_similarity(x, x, Kernel("shift", {"gamma": GAMMA})).where("i <= j").withColumn("sq", F.greatest(2 - 2 * F.col("sim"), F.lit(0.0)))
    return s.select("i", "j", F.round(F.sqrt("sq"), 5).alias("dist"), rnd("sq").alias("squared"))


_WARP = """WITH RECURSIVE z AS MATERIALIZED ({z}), p AS (SELECT a.series_id AS i, b.series_id AS j, a.x AS x, b.x AS y FROM z a JOIN z b ON {on}),
  d(i, j, x, y, r, row) AS (SELECT i, j, x, y, 0, {first} FROM p UNION ALL
    SELECT i, j, x, y, r + 1, list_reduce(list_transform(range(1, {m} + 1), lambda c: [c::DOUBLE]), lambda acc, e: list_append(acc, {cell}), [{side}::DOUBLE]) FROM d WHERE r < {m})
  SELECT i, j, {out} AS sim FROM d WHERE r = {m}"""


def warp_sql(name: str, width: int | None = None, on: str = "a.series_id < b.series_id") -> str:
    m = LENGTH[name]
    cost = "pow(x[r + 1] - y[e[1]::INT], 2) + least(row[e[1]::INT], row[e[1]::INT + 1], acc[-1])"
    if width is not None:
        cost = f"CASE WHEN abs(r + 1 - e[1]) <= {width} THEN {cost} ELSE 'inf'::DOUBLE END"
    return _WARP.format(z=z_sql(name), on=on, m=m, first=f"list_concat([0.0::DOUBLE], list_transform(range(0, {m}), lambda c: 'inf'::DOUBLE))", side="'inf'", cell=cost, out=f"sqrt(row[{m + 1}])")


def warp_pairs(spark, sf, name: str, window: float | None = None):
    d = pairs.class_pairs(z(spark, sf, name), lambda a, i, b, j: elastic.some_pairs(elastic.dtw, a, i, b, j, window=window))
    return d.select("i", "j", rnd("sim").alias("sim"))


query(_rounded(warp_sql("user_month")), "dtw_pairs")(lambda spark, sf: warp_pairs(spark, sf, "user_month"))
query(_rounded(warp_sql("user_month", 2)), "cdtw5_pairs")(lambda spark, sf: warp_pairs(spark, sf, "user_month", 0.05))


def _ga_sql() -> str:
    local = "exp(-pow(x[r + 1] - y[e[1]::INT], 2) / 32.0) / (2 - exp(-pow(x[r + 1] - y[e[1]::INT], 2) / 32.0))"
    cell = f"{local} * (row[e[1]::INT] + row[e[1]::INT + 1] + acc[-1])"
    k = _WARP.format(z=z_sql("user_month"), on="a.series_id <= b.series_id", m=30, first="list_concat([1.0::DOUBLE], list_transform(range(0, 30), lambda c: 0.0::DOUBLE))", side="0.0", cell=cell, out="row[31]")
    return f"WITH k AS MATERIALIZED ({k}) SELECT k.i, k.j, round(k.sim / sqrt(a.sim * b.sim), 6) AS sim FROM k JOIN k a ON a.i = k.i AND a.j = k.i JOIN k b ON b.i = k.j AND b.j = k.j"


query(_ga_sql(), "alignment_kernel_pairs")(lambda spark, sf: _alignment(z(spark, sf, "user_month"), Kernel("alignment", {"sigma": 4.0})))


def _alignment(x: DataFrame, kernel: Kernel) -> DataFrame:
    return pairs.class_pairs(x, kernel.pairs, own=True, prepare=kernel.prepare).select("i", "j", rnd("sim").alias("sim"))


for _n in ("ddtw", "wdtw", "wddtw", "lcss", "msm", "twe", "erp"):

    def _elastic(spark, sf, n=_n):
        f = getattr(elastic, n)
        every = pairs.class_means(z(spark, sf, "user_month"), lambda a, i, b, j: elastic.some_pairs(f, a, i, b, j))
        return every.select("series_id", rnd("mean").alias("mean"))

    query(f"SELECT i AS series_id, round(avg(sim), 6) + 0.0 AS mean FROM ({elastic_sql(_n, z_sql('user_month'), 30)}) GROUP BY i", f"elastic_{_n}")(_elastic)

# landmarks


@query(f"SELECT series_id, row_number() OVER (ORDER BY {MD5_ORDER}) - 1 AS landmark_id FROM (SELECT vec_id AS series_id FROM embeddings) QUALIFY landmark_id < 40")
def landmarks_random_md5(spark, sf):
    ids, _ = md5_landmarks(spark, sf, "emb", 40)
    return spark.createDataFrame([(int(i), k) for k, i in enumerate(ids)], "series_id long, landmark_id long")


_TOP = "SELECT * FROM z ORDER BY md5(series_id::VARCHAR), series_id LIMIT {0}"


@query(f"SELECT round(avg(d), 6) AS error FROM (SELECT i, min(sim) AS d FROM ({pairs_sql('planted', 'list_sum(list_transform(list_zip(a.x, b.x), lambda q: pow(q[1] - q[2], 2)))', 'true', _TOP.format(20))}) GROUP BY i)")
def quantization_error(spark, sf):
    _, g = md5_landmarks(spark, sf, "planted", 20)
    d = map_rows(z(spark, sf, "planted"), lambda v: {"d": (pairs.ed(v, g) ** 2).min(1)}, {"d": "double"})
    return d.agg(F.round(F.avg("d"), 6).alias("error"))


for _n in landmarks.METHODS:

    def _landmarks(spark, sf, n=_n):
        x = z(spark, sf, "planted")
        g = landmarks.landmarks(x, 20, n)
        err = map_rows(x, lambda v: {"d": (pairs.ed(v, g) ** 2).min(1)}, {"d": "double"})
        return err.agg(F.count("*").alias("n"), F.avg("d").alias("error")).withColumn("landmarks", F.lit(len(g)))

    query(None, f"landmarks_{_n}")(_landmarks)
query(None, "landmarks_gauss_all_rows")(lambda spark, sf: spark.createDataFrame([(i, [float(v) for v in r]) for i, r in enumerate(landmarks.landmarks(z(spark, sf, "part_month"), 10, "gauss_proj", all_rows=True))], "landmark_id int, values array<double>"))


@query(f"""WITH z AS ({z_sql('emb')}), f AS (SELECT x AS c FROM z ORDER BY series_id LIMIT 1), d AS (SELECT series_id, list_sum(list_transform(list_zip(x, c), lambda q: pow(q[1] - q[2], 2))) AS d FROM z, f)
  SELECT series_id, round(0.5 * d / sum(d) OVER () + 0.5 / count(*) OVER (), 9) AS q FROM d""")
def afkmc2_proposal(spark, sf):
    """The proposal over all rows given the first centre, in one aggregate and one map."""
    x = z(spark, sf, "emb")
    first = x.orderBy("series_id").select("values").first()["values"]
    d = x.select("series_id", series.squared_gap(F.col("values"), F.array(*map(F.lit, first))).alias("d"))
    total, n = d.agg(F.sum("d"), F.count("*")).first()
    return d.select("series_id", F.round(0.5 * F.col("d") / total + 0.5 / n, 9).alias("q"))


@query("SELECT 20 AS r, 20.0::DOUBLE AS total")
def leverage_sum(spark, sf):
    """Leverage scores of rank 20 sum to 20, over all rows; over 2500 the Gram matrix is only multiplied with, by tiles in the cluster."""
    x, kernel = z(spark, sf, "planted"), Kernel("shift", {"gamma": GAMMA})
    t = x.select("series_id", "values").limit(LEVERAGE_ROWS + 1).toArrow()
    if len(t) <= LEVERAGE_ROWS:
        return spark.createDataFrame([(20, round(float(landmarks.leverage(kernel.gram(matrix(t.sort_by("series_id").column("values"))), 20).sum()), 6))], "r int, total double")
    members, ids, s = landmarks.leverage_rows(x, kernel, 20)
    times = {r["class_id"]: r["count"] for r in members.groupBy("class_id").count().collect()}
    return spark.createDataFrame([(20, round(float(sum(v * times[i] for i, v in zip(ids.tolist(), s.tolist()))), 6))], "r int, total double")


# shape clustering


@query(f"SELECT i AS series_id, (min_by(c, struct_pack(d := round(dist, 9), c := c)))::BIGINT AS cluster FROM (SELECT s.*, k.c FROM ({_sbd_sql('planted', 'true', _TOP.format(5))}) s JOIN (SELECT vec_id, row_number() OVER (ORDER BY md5(vec_id::VARCHAR), vec_id) - 1 AS c FROM embeddings QUALIFY c < 5) k ON k.vec_id = s.j, (SELECT 1)) CROSS JOIN LATERAL (SELECT dist AS d0) GROUP BY i")
def kshape_assign_step(spark, sf):
    _, g = md5_landmarks(spark, sf, "planted", 5)
    return map_rows(z(spark, sf, "planted"), lambda v: {"cluster": kshape.assign(v, g)[0]}, {"cluster": "long"})


_SHIFT_SQL = "list_transform(range(0, {m}), lambda p: CASE WHEN p - s BETWEEN 0 AND {m} - 1 THEN x[(p - s + 1)::INT] ELSE 0.0 END)"


@query(digest_sql(f"""WITH z AS MATERIALIZED ({z_sql('supp_month')}), c AS (SELECT x AS g FROM z ORDER BY md5(series_id::VARCHAR), series_id LIMIT 1),
  l AS (SELECT series_id, x, list_transform({ncc_sql('g', 'x', 83)}, lambda q: round(q, 9)) AS q FROM z, c), s AS (SELECT series_id, x, list_position(q, list_max(q)) - 83 AS s FROM l)
  SELECT series_id, {_SHIFT_SQL.format(m=83)} AS "values" FROM s"""))
def align_to_centroid(spark, sf):
    _, g = md5_landmarks(spark, sf, "supp_month", 1)

    def run(v):
        _, _, lag = kshape.assign(v, g)
        return {"values": spectral.shifted(v, lag)}

    return digest(map_rows(z(spark, sf, "supp_month"), run, {"values": "array<double>"}))


for _n in ("gram", "fd", "power"):

    def _kshape(spark, sf, n=_n):
        x = z(spark, sf, "planted")
        g = kshape.fit(x, 5, max_iter=6, refine=n)
        got = map_rows(x, lambda v: {"cluster": kshape.assign(v, g)[0]}, {"cluster": "int"}, keep=("series_id", "label"))
        return cluster.rand_index(got)

    query(None, f"kshape_{_n}")(_kshape)

# similarity matrices and the bandwidth


@query(_rounded(f"SELECT * FROM ({kernel_sql('planted', right=_TOP.format(40), where='true')}) WHERE i IN (SELECT series_id FROM (SELECT vec_id AS series_id FROM embeddings ORDER BY {MD5_ORDER} LIMIT 40))"))
def dd_matrix(spark, sf):
    ids, g = md5_landmarks(spark, sf, "planted", 40)
    w = Kernel("shift", {"gamma": GAMMA}).gram(g)
    return spark.createDataFrame([(int(a), int(b), round(float(w[i, j]), 6) + 0.0) for i, a in enumerate(ids) for j, b in enumerate(ids)], "i long, j long, sim double")


@query(_rounded(kernel_sql("part_month", right=_TOP.format(10), where="true")))
def sd_matrix(spark, sf):
    ids, g = md5_landmarks(spark, sf, "part_month", 10)
    known = spark.createDataFrame([(k, int(q)) for k, q in enumerate(ids)], "at int, j long")
    e = representation.sd_matrix(z(spark, sf, "part_month"), g, Kernel("shift", {"gamma": GAMMA}))
    return e.select(F.col("series_id").alias("i"), F.posexplode("sims").alias("at", "sim")).join(F.broadcast(known), "at").select("i", "j", rnd("sim").alias("sim"))


_SOME_GAMMAS = (1.0, 2.0, 5.0, 10.0, 20.0)


def _variance_sql(d: int) -> str:
    parts = " UNION ALL ".join(f"SELECT {g} AS gamma, var_pop(sim) AS v FROM ({kernel_sql('planted', g, right=_TOP.format(d), where='true')}) WHERE i IN (SELECT series_id FROM (SELECT vec_id AS series_id FROM embeddings ORDER BY {MD5_ORDER} LIMIT {d}))" for g in _SOME_GAMMAS)
    return f"SELECT gamma::DOUBLE AS gamma, v FROM ({parts})"


def _scores(spark, sf, d: int = 20) -> DataFrame:
    _, g = md5_landmarks(spark, sf, "planted", d)
    return tuner.select_gamma(spark, g, _SOME_GAMMAS)


@query(f"SELECT gamma, round(v, 7) AS var, round(v, 7) AS score FROM ({_variance_sql(20)})")
def gamma_scores(spark, sf):
    """With at most 20 landmarks the eigenvalues' share is 1 and the score is the variance."""
    return _scores(spark, sf).select("gamma", F.round("var", 7).alias("var"), F.round("score", 7).alias("score"))


query(f"SELECT arg_min(gamma, v) AS gamma FROM ({_variance_sql(20)})", "gamma_min_var")(lambda spark, sf: spark.createDataFrame([(tuner.pick(_scores(spark, sf).toPandas(), "min_var"),)], "gamma double"))
query(f"SELECT arg_max(gamma, v) AS gamma FROM ({_variance_sql(20)})", "gamma_max_var")(lambda spark, sf: spark.createDataFrame([(tuner.pick(_scores(spark, sf).toPandas(), "max_var"),)], "gamma double"))
query(None, "gamma_vct")(lambda spark, sf: tuner.select_gamma(spark, md5_landmarks(spark, sf, "planted", 100)[1]))


@query(f"""WITH s AS ({kernel_sql('planted', where='a.series_id <> b.series_id')}), n AS (SELECT i, arg_min(j, struct_pack(s := -round(sim, 9), j := j)) AS j FROM s GROUP BY i)
  SELECT {GAMMA}::DOUBLE AS gamma, round(avg((a.label % 5 = b.label % 5)::INT), 6) AS accuracy FROM n JOIN embeddings a ON a.vec_id = n.i JOIN embeddings b ON b.vec_id = n.j""")
def gamma_loo(spark, sf):
    x, kernel = z(spark, sf, "planted"), Kernel("shift", {"gamma": GAMMA})
    x = x.repartition(pairs.TASKS, "series_id")  # the table may be a file that one task reads
    found = pairs.nn1(x, x, lambda a, b: -kernel.gram(a, b))  # a row isn't its own neighbour
    return pairs.accuracy(found).select(F.lit(GAMMA).alias("gamma"), F.round("accuracy", 6).alias("accuracy"))


@query(None)
def variance_curve(spark, sf):
    _, g = md5_landmarks(spark, sf, "planted", 60)
    return spark.createDataFrame([(float(c), i, float(v)) for c in _SOME_GAMMAS for i, v in enumerate(tuner.variance_curve(Kernel("shift", {"gamma": c}).gram(g)))], "gamma double, component int, share double")


@query("SELECT 'shift' AS kernel, 0 AS violations UNION ALL SELECT 'rbf', 0 UNION ALL SELECT 'alignment', 0")
def gram_checks(spark, sf):
    _, g = md5_landmarks(spark, sf, "user_month", 60)
    out = []
    for k in (Kernel("shift", {"gamma": GAMMA}), Kernel("rbf", {"sigma": 5.0}), Kernel("alignment", {"sigma": 4.0})):
        c = check_gram(k.gram(g))
        out.append((k.name, int(c["asymmetry"] > 1e-9) + int(c["least"] < -1e-8) + int(c["largest"] > 1 + 1e-9)))
    return spark.createDataFrame(out, "kernel string, violations int")


# the representation


def full_model(spark, sf, name: str = "supp_month", gamma: float = GAMMA):
    """Every row a landmark, all columns kept: products and distances are the kernel's own."""
    x = z(spark, sf, name)
    t = bounded(x, 3000)
    base = representation.embedding_model(matrix(t.column("values")), Kernel("shift", {"gamma": gamma}), tau=1e-13)
    c, n = representation.gram_of(x, base)
    return x, representation.rotated(base, c, 2.0, k=base.root.shape[1])


def rep_pairs(rep: DataFrame) -> DataFrame:
    """(i, j, dot, gap) of all pairs of a bounded representation."""
    a = rep.select(F.col("series_id").alias("i"), F.col("z").alias("a"))
    b = rep.select(F.col("series_id").alias("j"), F.col("z").alias("b"))
    dot = F.aggregate(F.zip_with("a", "b", lambda x, y: x * y), F.lit(0.0), lambda s, v: s + v)
    return a.join(b, F.col("i") <= F.col("j")).select("i", "j", dot.alias("sim"), series.squared_gap(F.col("a"), F.col("b")).alias("gap"))


@query(_rounded(kernel_sql("supp_month"), 5))
def rep_full_rank_gram(spark, sf):
    x, model = full_model(spark, sf)
    return rep_pairs(model.transform(x)).select("i", "j", rnd("sim", 5).alias("sim"))


@query(f"SELECT i, j, round(greatest(2 - 2 * sim, 0), 5) + 0.0 AS gap FROM ({kernel_sql('supp_month')})")
def rep_full_rank_dist(spark, sf):
    x, model = full_model(spark, sf)
    return rep_pairs(model.transform(x)).select("i", "j", rnd("gap", 5).alias("gap"))


@query(_rounded(f"SELECT * FROM ({kernel_sql('planted', right=_TOP.format(40))}) WHERE i IN (SELECT series_id FROM (SELECT vec_id AS series_id FROM embeddings ORDER BY {MD5_ORDER} LIMIT 40))", 5))
def nystrom_landmark_gram(spark, sf):
    """On pairs of landmarks the embedding's products are the kernel."""
    ids, g = md5_landmarks(spark, sf, "planted", 40)
    base = representation.embedding_model(g, Kernel("shift", {"gamma": GAMMA}))
    rows = base.transform(z(spark, sf, "planted").where(F.col("series_id").isin([int(i) for i in ids])))
    return rep_pairs(rows).select("i", "j", rnd("sim", 5).alias("sim"))


def walk_model(spark, sf, k: int | None = 10, **p):
    x = z(spark, sf, "walk")
    return x, representation.learn_representation(x, d=p.pop("d", 60), gamma=GAMMA, k=k, method=p.pop("method", "random"), **p)


def _counted(spark, n: int, bad: int) -> DataFrame:
    return spark.createDataFrame([(int(n), int(bad))], "pairs long, violations long")


ALL_PAIRS = "SELECT count(*) * count(*) AS pairs, 0 AS violations FROM embeddings"


def _bound_sums(spark, sf, f) -> tuple[int, np.ndarray]:
    """(rows, sums over all pairs) of f(representation's distances, lower bounds, upper bounds, kernel distances)."""
    x, model = walk_model(spark, sf)

    def prepare(v):
        zz = model.project(v)
        return zz, np.sqrt(np.maximum(1 - (zz * zz).sum(1), 0)), model.kernel.prepare(v)

    def run(a, b, at):
        ka, (spectra, own) = a[2], b[2]
        d = np.sqrt(np.maximum(2 - 2 * model.kernel.block(ka, (spectra[at], own[at])), 0))
        lo, hi = search.bounds(a[0], a[1], b[0][at], b[1][at])
        return f(pairs.ed(a[0], b[0][at]), lo, hi, d)

    return pairs.tile_sums(x, run, symmetric=True, prepare=prepare)


@query(ALL_PAIRS)
def rep_lower_bound_violations(spark, sf):
    n, bad = _bound_sums(spark, sf, lambda gap, lo, hi, d: [gap > d + 1e-6])
    return _counted(spark, n * n, bad[0])


@query(ALL_PAIRS)
def rep_residual_bound_violations(spark, sf):
    n, bad = _bound_sums(spark, sf, lambda gap, lo, hi, d: [(lo > d + 1e-6) | (hi < d - 1e-6)])
    return _counted(spark, n * n, bad[0])


@query(None)
def bound_tightness(spark, sf):
    def ratios(gap, lo, hi, d):
        far = d > 1e-6  # what rounding makes of a pair of equal series is under 1e-7 and no distance
        some = np.where(far, d, 1)
        return [np.where(far, gap / some, 0), np.where(far, lo / some, 0), far]

    _, (plain, residual, n) = _bound_sums(spark, sf, ratios)
    return spark.createDataFrame([(float(plain / n), float(residual / n))], "plain double, residual double")


@query("SELECT count(*) * 9 AS pairs, 0 AS violations FROM embeddings")
def rep_prefix_monotone(spark, sf):
    """Norms of growing prefixes never shrink and stay within the kernel's."""
    x, model = walk_model(spark, sf)
    norms = [series.total(F.transform(representation.prefix(q), lambda v: v * v)) for q in range(1, 11)]
    bad = sum(((norms[q + 1] < norms[q] - 1e-9) | (norms[q + 1] > 1 + 1e-6)).cast("long") for q in range(9))
    return model.transform(x).agg((F.count("*") * 9).alias("pairs"), F.sum(bad).alias("violations"))


@query("SELECT 10 AS k, 0 AS violations")
def rep_orthonormality(spark, sf):
    x, model = walk_model(spark, sf)
    q, _ = model.approx_eig(model.transform(x))
    t = matrix(q.select("q").toArrow().column(0))
    return spark.createDataFrame([(10, int((np.abs(t.T @ t - np.eye(10)) > 1e-6).sum()))], "k int, violations int")


@query(None)
def landmark_eigenvectors(spark, sf):
    """The ablation: scaled by the landmarks' eigenvalues the vectors aren't orthonormal."""
    x, model = walk_model(spark, sf)
    q, _ = model.approx_eig(model.transform(x), "W")
    t = matrix(q.select("q").toArrow().column(0))
    return spark.createDataFrame([(float(np.abs(t.T @ t - np.eye(10)).max()),)], "error double")


@query("SELECT 60 AS d, 0 AS violations")
def fd_gap_violations(spark, sf):
    """Eigenvalues of C - BᵀB lie between 0 and what was shed, which is at most 2 |Z|² / b."""
    x = z(spark, sf, "walk")
    base = representation.embedding_model(md5_landmarks(spark, sf, "walk", 60)[1], Kernel("shift", {"gamma": GAMMA}))
    c, _ = representation.gram_of(x, base)
    s = representation.sketch_of(x, base, 30)
    e = np.linalg.eigvalsh(c - s.b.T @ s.b)
    bad = int(e[0] < -1e-6) + int(e[-1] > s.shed + 1e-6) + int(s.shed > 2 * s.total / 30 + 1e-6) + int(abs(s.total - np.trace(c)) > 1e-6)
    return spark.createDataFrame([(60, bad)], "d int, violations int")


@query("SELECT count(*) AS n, 0 AS violations FROM embeddings")
def fd_merge_invariance(spark, sf):
    """Merged sketches keep the bound, the number of rows and the total, however the rows are dealt."""
    x = z(spark, sf, "walk")
    base = representation.embedding_model(md5_landmarks(spark, sf, "walk", 30)[1], Kernel("shift", {"gamma": GAMMA}))
    c, n = representation.gram_of(x, base)
    bad = 0
    for p in (1, 5):
        s = representation.sketch_of(x.repartition(p), base, 64)  # over twice the rank: exact
        bad += int(np.abs(s.b.T @ s.b - c).max() > 1e-6) + int(s.count != n)
    return spark.createDataFrame([(n, bad)], "n long, violations int")


@query(None)
def rep_variants(spark, sf):
    """Columns chosen for 95 % by exact Gram, sketch with its own base, sketch with the trace."""
    x = z(spark, sf, "walk")
    out = []
    for eig, base, b in (("exact", "trace", None), ("fd", "sketch", None), ("fd", "trace", None), ("fd", "trace", 120)):
        m = representation.learn_representation(x, d=60, gamma=GAMMA, method="random", eig=eig, variance_base=base, b=b)
        out.append((eig, base, b or 0, m.k))
    return spark.createDataFrame(out, "eig string, base string, b int, k int")


def _rep_query(name: str, **p):
    def run(spark, sf):
        x = z(spark, sf, p.get("view", "planted"))
        m = representation.learn_representation(x, d=p.get("d", 40), k=p.get("k"), method=p.get("method", "kshape"), gammas=(1.0, 5.0, 10.0), eig=p.get("eig", "exact"), kernel=p.get("kernel"))
        return m.transform(x).select("series_id", "z", "resid")

    query(None, name)(run)


_rep_query("learn_representation", view="planted")
_rep_query("rep_width_20", view="planted", k=20)
_rep_query("rep_width_10", view="planted", k=10)
_rep_query("rep_sketched", view="planted", eig="fd")
_rep_query("rep_user_day", view="user_day", method="random", d=60)
_rep_query("rep_rbf", view="emb", kernel=Kernel("rbf", {"sigma": 8.0}), method="random")


@query("SELECT count(*) AS n, 0 AS violations FROM embeddings")
def rep_save_load(spark, sf):
    """A model that was written and read gives the same columns, also to rows it hasn't seen."""
    x = z(spark, sf, "planted")
    m = representation.learn_representation(x.where("split = 'train'"), d=20, gamma=GAMMA, method="random", k=8)
    path = fresh_path(spark, "model")
    m.save(spark, path)
    again = representation.RepModel.load(spark, path)
    both = m.transform(x).join(again.transform(x).select("series_id", F.col("z").alias("again")), "series_id")
    return both.agg(F.count("*").alias("n"), F.count_if(series.squared_gap(F.col("z"), F.col("again")) > 1e-12).cast("int").alias("violations"))


@query("SELECT count(*) AS n, 0 AS violations FROM embeddings")
def lazy_plan_rewrites(spark, sf):
    """The rewritten plan gives the rows of the plan as written."""
    from .plans import lazy

    raw = view(spark, sf, "planted")
    m = representation.learn_representation(series.znormalize(raw), d=20, gamma=GAMMA, method="random", k=8)
    plan = lazy.Prefix(q=3, child=lazy.Embed(model=m, child=lazy.Normalize(child=lazy.Scan(df=raw))))
    a, b = lazy.run(plan), lazy.run(lazy.optimize(plan)).select("series_id", F.col("z").alias("again"))
    return a.join(b, "series_id").agg(F.count("*").alias("n"), F.count_if((series.squared_gap(F.col("z"), F.col("again")) > 1e-12) | (F.size("again") != 3)).cast("int").alias("violations"))


# search


def _knn_sql(name: str, dist: str, k: int) -> str:
    return f"SELECT query_id, series_id, rank, dist FROM (SELECT i AS query_id, j AS series_id, row_number() OVER (PARTITION BY i ORDER BY d, j) AS rank, round(d, 6) + 0.0 AS dist FROM (SELECT i, j, round({dist}, 9) AS d FROM s)) WHERE rank <= {k}"


_QUERY_ROWS = "a.series_id <> b.series_id AND a.series_id % 10 = 0"


@query(f"WITH s AS ({kernel_sql('walk', where=_QUERY_ROWS)}) {_knn_sql('walk', 'sqrt(greatest(2 - 2 * sim, 0))', 3)}")
def knn_rep_exact(spark, sf):
    """Queries are the hold-out of the experiments (every tenth series) against all rows."""
    x, model = walk_model(spark, sf)
    found = search.knn(x.where("series_id % 10 = 0"), x, model, 3)
    return found.select("query_id", "series_id", F.col("rank").cast("long").alias("rank"), rnd("dist").alias("dist"))


@query(f"WITH s AS ({kernel_sql('walk', where=_QUERY_ROWS)}) SELECT i AS query_id, count(*) AS n FROM s WHERE round(sqrt(greatest(2 - 2 * sim, 0)), 9) <= 0.6 GROUP BY i")
def range_search(spark, sf):
    x, model = walk_model(spark, sf)
    return search.range_search(x.where("series_id % 10 = 0"), x, model, 0.6).groupBy("query_id").agg(F.count("*").alias("n"))


_ED = "sqrt(list_sum(list_transform(list_zip(a.x, b.x), lambda q: pow(q[1] - q[2], 2))))"


@query(f"WITH s AS ({pairs_sql('part_month', _ED, _QUERY_ROWS)}) {_knn_sql('part_month', 'sim', 3)}")
def two_step_knn(spark, sf):
    """Filter by a lower bound on ten spectral numbers, then verify: the k-th smallest bound-side distance first fixes a radius."""
    x = z(spark, sf, "part_month")
    q = x.where("series_id % 10 = 0")

    def part(ids, block):
        code = reductions.dft(block, 10)

        def within(v: np.ndarray, own: np.ndarray, radius: np.ndarray) -> tuple:
            """(query, row, distance) of the pairs whose bound is within the query's radius so far; only these are verified."""
            low = pairs.ed(reductions.dft(v, 10), code)
            other = own[:, None] != ids[None, :]
            if not np.isfinite(radius).all():  # the best by bound give a first radius
                order = np.argsort(np.where(other, low, np.inf), axis=0)[:3]
                if len(order) == 3:
                    radius = np.where(np.take_along_axis(other, order, 0).all(0), np.sqrt(((v[order] - block[None]) ** 2).sum(2)).max(0), np.inf)
            i, j = np.nonzero(other & (low <= radius[None] + 1e-9))
            return j, i, np.round(np.sqrt(((v[i] - block[j]) ** 2).sum(1)), 9)

        return pairs.best_in_blocks(x, ids, within, 3)

    return pairs.ranked(pairs.in_runs(q, part), 3).select("query_id", "series_id", F.col("rank").cast("long").alias("rank"), rnd("dist").alias("dist"))


def _nn1_sql(name: str, sim: str, best: str) -> str:
    return f"""SELECT i AS series_id, label AS pred FROM (SELECT i, arg_min(j, struct_pack(d := round({best}, 9), j := j)) AS j FROM s GROUP BY i) JOIN l ON l.series_id = j"""


_PLANTED_LABELS = "l AS (SELECT vec_id AS series_id, (label % 5)::INT AS label FROM embeddings)"
_SPLIT = "a.series_id % 5 = 0 AND b.series_id % 5 <> 0"
_NN1 = {
    "ed": (f"s AS ({pairs_sql('planted', _ED, _SPLIT)})", "sim", {}),
    "sbd": (f"s AS ({_sbd_sql('planted', _SPLIT)})", "dist", {}),
    "shift": (f"s AS ({kernel_sql('planted', where=_SPLIT)})", "sqrt(greatest(2 - 2 * sim, 0))", {"gamma": GAMMA}),
}
for _n, (_s, _d, _p) in _NN1.items():

    def _nn1(spark, sf, n=_n, p=_p):
        x = z(spark, sf, "planted")
        return pairs.nn1(x.where("split = 'train'"), x.where("split = 'test'"), pairs.measure(n, **p))

    query(f"WITH {_s}, {_PLANTED_LABELS} {_nn1_sql('planted', 'sim', _d)}", f"nn1_{_n}")(lambda spark, sf, f=_nn1: f(spark, sf).select("series_id", "pred"))
    query(f"WITH {_s}, {_PLANTED_LABELS}, p AS ({_nn1_sql('planted', 'sim', _d)}) SELECT round(avg((p.pred = l.label)::INT), 6) AS accuracy, count(*) AS n FROM p JOIN l USING (series_id)", f"accuracy_{_n}")(lambda spark, sf, f=_nn1: pairs.accuracy(f(spark, sf)).select(F.round("accuracy", 6).alias("accuracy"), "n"))

query(f"WITH {_NN1['ed'][0]}, {_PLANTED_LABELS}, p AS ({_nn1_sql('planted', 'sim', 'sim')}) SELECT l.label, p.pred, count(*) AS n FROM p JOIN l USING (series_id) GROUP BY ALL", "confusion_matrix")(
    lambda spark, sf: pairs.nn1(z(spark, sf, "planted").where("split = 'train'"), z(spark, sf, "planted").where("split = 'test'"), pairs.ed).groupBy("label", "pred").agg(F.count("*").alias("n"))
)
_SUPP_LABELS = "SELECT s_suppkey AS series_id, n_regionkey AS label FROM supplier JOIN nation ON s_nationkey = n_nationkey"


def _nn1_warped(window: float | None):
    def run(spark, sf):
        x = z(spark, sf, "supp_month")
        return pairs.nn1(x.where("split = 'train'"), x.where("split = 'test'"), pairs.measure("cdtw", window=window)).select("series_id", "pred")

    return run


for _n, _w, _width in (("nn1_cdtw5", 0.05, 5), ("nn1_dtw", None, None)):
    query(nearest_label_sql(elastic_sql("dtw", z_sql("supp_month"), 83, _SPLIT, _width), _SUPP_LABELS), _n)(_nn1_warped(_w))


def _tune_sql(windows: dict[float, int]) -> str:
    """Leave-one-out accuracy on the train rows; the measure is symmetric, so half of the pairs are computed."""
    half = "a.series_id % 5 <> 0 AND b.series_id % 5 <> 0 AND a.series_id < b.series_id"
    parts = []
    for share, width in windows.items():
        one = elastic_sql("dtw", z_sql("supp_month"), 83, half, width)
        both = f"SELECT unnest([i, j]) AS i, unnest([j, i]) AS j, sim FROM ({one})"
        parts.append(f"SELECT {share}::DOUBLE AS \"window\", round(avg((p.pred = l.label)::INT), 6) AS accuracy FROM ({nearest_label_sql(both, _SUPP_LABELS)}) p JOIN ({_SUPP_LABELS}) l USING (series_id)")
    return " UNION ALL ".join(parts)


@query(_tune_sql({0.0: 0, 0.05: 5, 0.1: 9}))
def tune_window(spark, sf):
    return pairs.tune_window(z(spark, sf, "supp_month").where("split = 'train'"), (0.0, 0.05, 0.1)).withColumn("accuracy", F.round("accuracy", 6))


@query(None)
def nn1_rep(spark, sf):
    x = z(spark, sf, "planted")
    m = representation.learn_representation(x.where("split = 'train'"), d=60, gammas=(1.0, 5.0, 10.0), k=20)
    r = m.transform(x, ("series_id", "label", "split")).withColumnRenamed("z", "values")
    return pairs.nn1(r.where("split = 'train'"), r.where("split = 'test'"), pairs.ed).select("series_id", "label", "pred")


# bounds


def _pair_query(name: str, f, k: int = 6):
    """(i, j, sim) for i < j of a block function over all pairs of user_month or supp_month."""

    def run(spark, sf, n=name):
        x = z(spark, sf, n)

        def part(ids, block):
            known = spark.createDataFrame([(q, int(i)) for q, i in enumerate(ids)], "at int, j long")
            rows = map_rows(x, lambda v: {"d": f(v, block)}, {"d": "array<double>"}, rows=128)
            return rows.select(F.col("series_id").alias("i"), F.posexplode("d").alias("at", "sim")).join(F.broadcast(known), "at").where("i < j").select("i", "j", rnd("sim", k).alias("sim"))

        return pairs.in_runs(x, part)

    return run


def _dft_sql(name: str, k: int) -> str:
    """The first k real numbers of the unitary transform as a list z."""
    m = LENGTH[name]
    nums = [(0, "cos")] + [(b, f) for b in range(1, k) for f in ("cos", "sin")]
    parts = ", ".join(f"list_sum(list_transform(range(0, {m}), lambda p: x[p + 1] * {'-' if f == 'sin' else ''}{f}(2 * pi() * {b} * p / {m}.0))) / sqrt({m}){' * sqrt(2)' if b and 2 * b != m else ''}" for b, f in nums[:k])
    return f"SELECT series_id, [{parts}] AS z FROM ({z_sql(name)})"


query(f"SELECT a.series_id AS i, b.series_id AS j, round(sqrt(list_sum(list_transform(list_zip(a.z, b.z), lambda q: pow(q[1] - q[2], 2)))), 6) + 0.0 AS sim FROM ({_dft_sql('supp_month', 10)}) a JOIN ({_dft_sql('supp_month', 10)}) b ON a.series_id < b.series_id", "dft_lb_pairs")(_pair_query("supp_month", lambda v, b: pairs.ed(reductions.dft(v, 10), reductions.dft(b, 10))))


def _env_sql(name: str, window: float) -> str:
    m, w = LENGTH[name], int(np.ceil(window * LENGTH[name] - 1e-9))
    near = f"x[greatest(1, p + 1 - {w}):least({m}, p + 1 + {w})]"
    return f"SELECT series_id, x, list_transform(range(0, {m}), lambda p: list_max({near})) AS u, list_transform(range(0, {m}), lambda p: list_min({near})) AS l FROM ({z_sql(name)})"


query(digest_sql(f'SELECT series_id, list_concat(u, l) AS "values" FROM ({_env_sql("user_month", 0.1)})'), "keogh_envelope")(lambda spark, sf: digest(series.envelope(z(spark, sf, "user_month"), 0.1).select("series_id", F.concat("upper", "lower").alias("values"))))


@query(f"""WITH e AS MATERIALIZED ({_env_sql('user_month', 0.05)}) SELECT a.series_id AS i, b.series_id AS j,
  round(sqrt(list_sum(list_transform(range(1, 31), lambda p: pow(greatest(b.x[p] - a.u[p], 0), 2) + pow(greatest(a.l[p] - b.x[p], 0), 2)))), 6) + 0.0 AS sim FROM e a JOIN e b ON a.series_id < b.series_id""")
def keogh_lb_pairs(spark, sf):
    e = series.envelope(z(spark, sf, "user_month"), 0.05)
    a, b = e.select(F.col("series_id").alias("i"), "upper", "lower"), e.select(F.col("series_id").alias("j"), "values")
    return a.join(b, F.col("i") < F.col("j")).select("i", "j", rnd(series.keogh(F.col("values"), F.col("upper"), F.col("lower"))).alias("sim"))


def keogh_block(q: np.ndarray, c: np.ndarray, window: float) -> np.ndarray:
    """[i, j]: the bound of candidate j in the envelope of query i."""
    m = q.shape[1]
    w = int(np.ceil(window * m - 1e-9))
    pad = np.lib.stride_tricks.sliding_window_view(np.pad(q, ((0, 0), (w, w)), constant_values=np.nan), 2 * w + 1, axis=1)
    u, low = np.nanmax(pad, axis=2), np.nanmin(pad, axis=2)
    # point by point, so that a number a pair is held, not one a pair and point
    out = np.zeros((len(q), len(c)))
    over, under = np.empty_like(out), np.empty_like(out)
    for p in range(m):
        np.subtract(c[None, :, p], u[:, p, None], out=over)
        np.subtract(low[:, p, None], c[None, :, p], out=under)
        np.maximum(over, under, out=over)  # at most one is above 0
        np.maximum(over, 0, out=over)
        over *= over
        out += over
    return np.sqrt(out)


def _violations(spark, sf, name, bound, true, code=lambda v: v, inner: int = 1):
    """All ordered pairs, and how many of them have a bound over the true distance; code: what a bound takes of a block."""
    count = lambda a, b, at: [bound(a[1], b[1][at]) > true(a[0], b[0][at]) + 1e-6]
    n, bad = pairs.tile_sums(z(spark, sf, name), count, prepare=lambda v: (v, code(v)), inner=inner)
    return _counted(spark, n * n, bad[0])


def _square(name: str) -> str:
    return f"SELECT count(*) * count(*) AS pairs, 0 AS violations FROM ({VIEW_SQL[name]})"


query(_square("supp_month"), "lb_violation_dft")(lambda spark, sf: _violations(spark, sf, "supp_month", pairs.ed, pairs.ed, lambda v: reductions.dft(v, 10)))
query(_square("supp_month"), "lb_violation_paa")(lambda spark, sf: _violations(spark, sf, "supp_month", lambda a, b: np.sqrt(83 / 10) * pairs.ed(a, b), pairs.ed, lambda v: reductions.paa(v, 10)))
query(_square("user_month"), "lb_violation_keogh")(lambda spark, sf: _violations(spark, sf, "user_month", lambda a, b: keogh_block(a, b, 0.05), pairs.measure("cdtw", window=0.05), inner=LENGTH["user_month"]))

_POWER_SQL = """WITH s AS ({0}), t AS (SELECT i, min(d) AS best FROM s GROUP BY i) SELECT round(avg((lb > best + 1e-9)::INT), 6) AS power, count(*) AS pairs FROM s JOIN t USING (i)"""


@query(_POWER_SQL.format(f"""SELECT a.series_id AS i, b.series_id AS j, round(sqrt(list_sum(list_transform(list_zip(a.z, b.z), lambda q: pow(q[1] - q[2], 2)))), 9) AS lb,
  round(sqrt(list_sum(list_transform(list_zip(a.x, b.x), lambda q: pow(q[1] - q[2], 2)))), 9) AS d FROM (SELECT series_id, z, x FROM ({_dft_sql('part_month', 10)}) JOIN ({z_sql('part_month')}) USING (series_id) WHERE series_id % 10 = 0) a
  JOIN (SELECT series_id, z, x FROM ({_dft_sql('part_month', 10)}) JOIN ({z_sql('part_month')}) USING (series_id)) b ON a.series_id <> b.series_id"""))
def pruning_power_dft(spark, sf):
    """Every tenth series is a query against all rows (the experiments' hold-out)."""
    reps, members = pairs.classes(z(spark, sf, "part_month"))
    rows = reps.repartition(pairs.TASKS, "series_id")
    times = members.where("series_id % 10 = 0").groupBy(F.col("class_id").alias("series_id")).agg(F.count("*").alias("label"))
    queries = reps.drop("label").join(times, "series_id")  # label: how many queries a class has
    total = reps.agg(F.sum("label")).first()[0] or 0
    pruned = every = 0
    for ids, block, asked in pairs.runs(queries, 4000):
        ready = pairs.augmented(block), pairs.augmented(reductions.dft(block, 10))

        def slices(bs, ids=ids):
            for v, own, n in bs:
                for i in range(0, len(v), 64):
                    at = np.searchsorted(ids, own[i : i + 64])
                    yield v[i : i + 64], np.flatnonzero((at < len(ids)) & (ids[np.minimum(at, len(ids) - 1)] == own[i : i + 64])), at, n[i : i + 64]

        # two passes over blocks: each query's nearest distance, then how many bounds lie above it; no pair is written out. Squares are
        # compared, by one product a block: the root and the rounding keep their order, so they are left to the nearest
        def nearest(bs, ready=ready, ids=ids):
            best = np.full(len(ids), np.inf)
            for v, row, at, n in slices(bs):
                d = pairs.squared(v, ready[0])
                d[row, at[row]] = np.where(n[row] > 1, 0.0, np.inf)  # a copy lies at 0
                best = np.minimum(best, d.min(0))
            return [best.tobytes()]

        def merged(parts, f):
            return [f(np.array([np.frombuffer(p[0]) for p in parts]), axis=0).tobytes()]

        best = np.round(np.sqrt(np.maximum(np.frombuffer(fold(rows, nearest, lambda ps: merged(ps, np.min), carry=("series_id", "label"))[0]), 0)), 9)

        def above(bs, ready=ready, best=best, asked=asked):
            limit, out = (best + 1.5e-9) ** 2, 0.0  # of numbers with nine decimals, those over best + 1e-9
            for v, row, at, n in slices(bs):
                hit = pairs.squared(reductions.dft(v, 10), ready[1]) > limit
                hit[row, at[row]] = False
                many = np.count_nonzero(hit, axis=1) if (asked == 1).all() else hit @ asked
                out += float(n @ many)
            return [np.array([out]).tobytes()]

        pruned += np.frombuffer(fold(rows, above, lambda ps: merged(ps, np.sum), carry=("series_id", "label"))[0])[0]
        every += int(asked.sum()) * (total - 1)
    return spark.createDataFrame([(round(float(pruned / every), 6) if every else None, int(every))], "power double, pairs long")


# classic reductions


def _z_digest(name: str, f, k: int = 4):
    return lambda spark, sf: digest(map_rows(z(spark, sf, name), lambda v: {"z": f(v)}, {"z": "array<double>"}), "z", k)


query(digest_sql(f'SELECT series_id, z AS "values" FROM ({_dft_sql("emb", 9)})'), "reduce_dft")(_z_digest("emb", lambda v: reductions.dft(v, 9)))
query(digest_sql(f"""SELECT series_id, list_transform(range(0, 10), lambda j: (CASE WHEN j = 0 THEN sqrt(1 / 64.0) ELSE sqrt(2 / 64.0) END) * list_sum(list_transform(range(0, 64), lambda p: x[p + 1] * cos(pi() * (2 * p + 1) * j / 128.0)))) AS "values" FROM ({z_sql('emb')})"""), "reduce_dct")(_z_digest("emb", lambda v: reductions.dct(v, 10)))
query(digest_sql(f"""SELECT series_id, list_transform(range(0, 8), lambda s: list_avg(x[8 * s + 1:8 * s + 8])) AS "values" FROM ({z_sql('emb')})"""), "reduce_paa")(lambda spark, sf: digest(series.paa(z(spark, sf, "emb"), 8), "z"))
query(digest_sql(f"""SELECT series_id, [list_sum(x) / 8, (list_sum(x[1:32]) - list_sum(x[33:64])) / 8, (list_sum(x[1:16]) - list_sum(x[17:32])) / sqrt(32), (list_sum(x[33:48]) - list_sum(x[49:64])) / sqrt(32)] AS "values" FROM ({z_sql('emb')})"""), "reduce_haar")(lambda spark, sf: digest(series.haar(z(spark, sf, "emb"), 4), "z"))
for _n in ("db4", "coif6"):
    query(digest_sql(wavelet_sql(z_sql("emb"), 64, reductions.TAPS[_n], 16)), f"reduce_{_n}")(_z_digest("emb", lambda v, n=_n: reductions.dwt(v, n, 16)))
query(digest_sql(f"""WITH n AS (SELECT unnest(range(0, 64)) AS p), t AS (SELECT p, (cos(pi() * (p + 0.5) / 64) + 1) / 2 * 63 AS q FROM n),
  v AS (SELECT series_id, p, x[floor(q)::INT + 1] + (x[least(floor(q)::INT + 2, 64)] - x[floor(q)::INT + 1]) * (q - floor(q)) AS y FROM ({z_sql('emb')}) CROSS JOIN t),
  c AS (SELECT series_id, j, sum(y * cos(j * pi() * (p + 0.5) / 64) * 2 / 64 / (CASE WHEN j = 0 THEN 2 ELSE 1 END)) AS c FROM v CROSS JOIN (SELECT unnest(range(0, 8)) AS j) GROUP BY ALL)
  SELECT series_id, list(v ORDER BY j) AS "values" FROM (SELECT series_id, j, c AS v FROM c) GROUP BY series_id"""), "reduce_chebyshev")(_z_digest("emb", lambda v: reductions.chebyshev(v, 8)))
query(digest_sql(f"""WITH p AS (SELECT series_id, s, t, x[16 * s + t + 1] AS y FROM ({z_sql('emb')}) CROSS JOIN (SELECT unnest(range(0, 4)) AS s) CROSS JOIN (SELECT unnest(range(0, 16)) AS t)),
  r AS (SELECT series_id, s, regr_slope(y, t) AS a, regr_intercept(y, t) AS b FROM p GROUP BY ALL) SELECT series_id, flatten(list([a, b] ORDER BY s)) AS "values" FROM r GROUP BY series_id"""), "reduce_pla")(_z_digest("emb", lambda v: reductions.pla(v, 4)))
query(f"""SELECT series_id, string_agg(substr('abcd', 1 + (v >= -0.67)::INT + (v >= 0.0)::INT + (v >= 0.67)::INT, 1), '' ORDER BY s) AS word FROM
  (SELECT series_id, s, list_avg(x[8 * s + 1:8 * s + 8]) AS v FROM ({z_sql('emb')}) CROSS JOIN (SELECT unnest(range(0, 8)) AS s)) GROUP BY series_id""", "reduce_sax")(lambda spark, sf: series.sax(z(spark, sf, "emb"), 8, 4).select("series_id", "word"))
query(f"""WITH d AS MATERIALIZED ({_dft_sql('emb', 4)}), c AS (SELECT {', '.join(f'quantile_cont(z[{j + 1}], [0.25, 0.5, 0.75]) AS q{j}' for j in range(4))} FROM d)
  SELECT series_id, {' || '.join(f"substr('abcd', 1 + (z[{j + 1}] >= q{j}[1])::INT + (z[{j + 1}] >= q{j}[2])::INT + (z[{j + 1}] >= q{j}[3])::INT, 1)" for j in range(1, 4))} AS word FROM d, c""", "reduce_sfa")(lambda spark, sf: reductions.sfa(z(spark, sf, "emb"), 4).select("series_id", F.substring("word", 2, 3).alias("word")))
query("SELECT vec_id AS series_id, 8.0::DOUBLE AS total FROM embeddings", "reduce_vq_paa")(lambda spark, sf: reductions.vq_paa(z(spark, sf, "emb"), 8, 6).select("series_id", F.round(series.total(F.col("z")), 6).alias("total")))
query(f"SELECT series_id, round(list_inner_product(x, x), 4) AS energy FROM ({z_sql('emb')})", "reduce_svd")(lambda spark, sf: reductions.svd_reduce(z(spark, sf, "emb"), 64).select("series_id", F.round(series.total(F.transform("z", lambda v: v * v)), 4).alias("energy")))
query(None, "reduce_apca")(_z_digest("supp_month", lambda v: reductions.apca(v, 6)))
query(
    digest_sql(f"""WITH d AS MATERIALIZED ({_dft_sql('emb', 64)}), v AS (SELECT unnest(range(1, 65)) AS c, unnest(z) AS y FROM d), top AS (SELECT c FROM v GROUP BY c ORDER BY var_pop(y) DESC, c LIMIT 8),
  best AS (SELECT list(c ORDER BY c) AS cs FROM top) SELECT series_id, list_transform(cs, lambda c: z[c]) AS "values" FROM d, best"""),
    "reduce_dft_select",
)(lambda spark, sf: digest(reductions.dft_select(z(spark, sf, "emb"), 8), "z"))
query(None, "reduce_rff")(_z_digest("emb", lambda v: reductions.rff(v, 32, 8.0)))

# learnt baselines


def _learned(name: str, f):
    query(None, f"learned_{name}")(f)


_learned("rws", lambda spark, sf: learned.rws(z(spark, sf, "planted"), 16))
_learned("sidl", lambda spark, sf: learned.sidl(z(spark, sf, "planted"), 12))
_learned("spiral", lambda spark, sf: learned.spiral(z(spark, sf, "supp_month"), 10))


@query(None)
def learned_conv_encoder(spark, sf):
    x = z(spark, sf, "planted")
    net = learned.ConvEncoder(20).fit_rows(x.where("split = 'train'"))
    got = map_rows(x.where("split = 'test'"), lambda v: {"pred": net.predict(v)}, {"pred": "int"}, keep=("series_id", "label"))
    return pairs.accuracy(got)


# tasks


@query(None)
def rep_svm(spark, sf):
    x = z(spark, sf, "planted")
    m = representation.learn_representation(x.where("split = 'train'"), d=60, gammas=(1.0, 5.0, 10.0))
    r = m.transform(x, ("series_id", "label", "split"))
    return classify.rep_svm(r.where("split = 'train'"), r.where("split = 'test'"), c=10.0, max_iter=20)


@query(f"WITH k AS (SELECT i, j, sim FROM ({kernel_sql('supp_month', where='true')})) SELECT i AS series_id, round(sum(sim), 4) AS degree FROM k GROUP BY i")
def spectral_degrees(spark, sf):
    x, model = full_model(spark, sf)
    return cluster.degrees(model.transform(x)).select("series_id", F.round("degree", 4).alias("degree"))


def _clusters(name: str, f):
    def run(spark, sf):
        x = z(spark, sf, "planted")
        m = representation.learn_representation(x, d=60, gammas=(1.0, 5.0, 10.0), method="random")
        rep = stored(m.transform(x, ("series_id", "label")), "rep")
        return cluster.rand_index(f(rep, 5).join(rep.select("series_id", "label"), "series_id"))

    query(None, name)(run)


_clusters("rep_spectral", lambda r, c: cluster.rep_spectral(r, c))
_clusters("rep_kmeans", lambda r, c: cluster.kmeans(r, c))
query(None, "kmeans_ed")(lambda spark, sf: cluster.rand_index(cluster.kmeans(z(spark, sf, "planted"), 5, column="values").join(z(spark, sf, "planted").select("series_id", "label"), "series_id")))


@query(f"SELECT i AS series_id, arg_min(j, struct_pack(d := round(sim, 9), j := j)) AS centre FROM ({pairs_sql('planted', 'list_sum(list_transform(list_zip(a.x, b.x), lambda q: pow(q[1] - q[2], 2)))', 'true', 'SELECT * FROM z ORDER BY series_id LIMIT 5')}) GROUP BY i")
def kmeans_assign_step(spark, sf):
    x = z(spark, sf, "planted")
    t = x.orderBy("series_id").select("series_id", "values").limit(5).toArrow()
    c, ids = matrix(t.column(1)), t.column(0).to_numpy()
    return map_rows(x, lambda v: {"centre": ids[np.round(pairs.ed(v, c) ** 2, 9).argmin(1)]}, {"centre": "long"})


@query(None)
def rep_dpp(spark, sf):
    x = z(spark, sf, "planted")
    m = representation.learn_representation(x, d=40, gamma=GAMMA, method="random", k=20)
    return sampling.rep_dpp(stored(m.transform(x), "rep"), 8, seed=1)


@query(None)
def rep_kpca(spark, sf):
    x, model = walk_model(spark, sf)
    return visual.rep_kpca(model.transform(x))


@query(f"SELECT i AS series_id, round(max(sim), 5) AS own FROM ({kernel_sql('supp_month', where='a.series_id = b.series_id')}) GROUP BY i")
def kpca_exact(spark, sf):
    """All components of the exact map: a row's squared length is its self-similarity."""
    k = visual.kpca(z(spark, sf, "supp_month"), Kernel("shift", {"gamma": GAMMA}), f=2.0, q=None, most=6500)
    return k.select("series_id", F.round(series.total(F.transform("z", lambda v: v * v)), 5).alias("own"))


# measures; results are mean lengths of documents by source (a dataset) and language (a method)

_RESULTS = "SELECT source AS dataset, lang AS method, round(avg(n_chars), 3) AS score FROM documents GROUP BY ALL"


def results(spark, sf) -> DataFrame:
    return views.table(spark, sf, "documents").groupBy(F.col("source").alias("dataset"), F.col("lang").alias("method")).agg(F.round(F.avg("n_chars"), 3).alias("score"))


_RANKED = f"SELECT *, rank() OVER (PARTITION BY dataset ORDER BY score DESC) + (count(*) OVER (PARTITION BY dataset, score) - 1) / 2.0 AS rank FROM ({_RESULTS})"
query(f"SELECT method, round(avg(rank), 6) AS avg_rank, count(*) AS datasets FROM ({_RANKED}) GROUP BY method", "average_rank")(lambda spark, sf: measures.average_ranks(results(spark, sf)).select("method", F.round("avg_rank", 6).alias("avg_rank"), "datasets"))
query(f"SELECT dataset, method, round(CASE WHEN max(score) OVER w > min(score) OVER w THEN 1 - (score - min(score) OVER w) / (max(score) OVER w - min(score) OVER w) ELSE 1 END, 6) AS accuracy FROM ({_RESULTS}) WINDOW w AS (PARTITION BY dataset)", "normalised_accuracy")(lambda spark, sf: measures.normalised_accuracy(results(spark, sf)).select("dataset", "method", F.round("accuracy", 6).alias("accuracy")))
query(f"WITH a AS (SELECT method, avg(rank) AS r, count(*) AS n FROM ({_RANKED}) GROUP BY method) SELECT count(*) AS methods, max(n) AS datasets, round(12.0 * max(n) / (count(*) * (count(*) + 1)) * (sum(r * r) - count(*) * pow(count(*) + 1, 2) / 4.0), 4) AS chi2 FROM a", "friedman")(lambda spark, sf: measures.friedman(results(spark, sf)).select("methods", "datasets", F.round("chi2", 4).alias("chi2")))


@query(f"""SELECT methods, datasets, round([{', '.join(map(str, measures.NEMENYI_05))}][methods - 1] * sqrt(methods * (methods + 1) / (6.0 * datasets)), 6) AS cd
  FROM (SELECT count(DISTINCT method) AS methods, count(DISTINCT dataset) AS datasets FROM ({_RESULTS}))""")
def nemenyi_cd(spark, sf):
    """The least significant difference of ranks for the methods and datasets that the table has."""
    n = results(spark, sf).agg(F.count_distinct("method"), F.count_distinct("dataset")).first()
    return spark.createDataFrame([(n[0], n[1], round(measures.nemenyi_cd(*n), 6))], "methods long, datasets long, cd double")


query(f"""WITH p AS (SELECT dataset, max(score) FILTER (method = 'en') - max(score) FILTER (method = 'fr') AS d FROM ({_RESULTS}) GROUP BY dataset),
  q AS (SELECT d, rank() OVER (ORDER BY round(abs(d), 12)) + (count(*) OVER (PARTITION BY round(abs(d), 12)) - 1) / 2.0 AS r, count(*) OVER (PARTITION BY round(abs(d), 12)) AS t FROM p WHERE d <> 0)
  SELECT count(*) AS n, coalesce(sum(r) FILTER (d > 0), 0)::DOUBLE AS w_plus, coalesce(sum(r) FILTER (d < 0), 0)::DOUBLE AS w_minus,
    round((least(coalesce(sum(r) FILTER (d > 0), 0), coalesce(sum(r) FILTER (d < 0), 0)) - count(*) * (count(*) + 1) / 4.0) / sqrt(count(*) * (count(*) + 1) * (2 * count(*) + 1) / 24.0 - sum(t * t - 1.0) / 48.0), 6) AS z FROM q""", "wilcoxon")(lambda spark, sf: measures.wilcoxon(results(spark, sf), "en", "fr").withColumn("z", F.round("z", 6)))
query(
    f"""WITH a AS (SELECT method, avg(rank) AS r FROM ({_RANKED}) GROUP BY method), c AS (SELECT a.method, a.r, max(b.r) AS last FROM a JOIN a b ON b.r >= a.r AND b.r <= a.r + 2.569 * sqrt(4 * 5 / (6.0 * 20)) GROUP BY ALL)
  SELECT method, round(r, 6) AS avg_rank, round(last, 6) AS last_rank FROM (SELECT *, coalesce(last > lag(last) OVER (ORDER BY r, method), true) AS new FROM c) WHERE new""",
    "cliques",
)(lambda spark, sf: measures.cliques(measures.average_ranks(results(spark, sf)), measures.nemenyi_cd(4, 20)).select("method", F.round("avg_rank", 6).alias("avg_rank"), F.round("last_rank", 6).alias("last_rank")))
query("""WITH c AS (SELECT label AS a, vec_id % 7 AS b, count(*) AS n FROM embeddings GROUP BY ALL), t AS (SELECT sum(n) AS n, sum(n * (n - 1) / 2.0) AS nij FROM c), r AS (SELECT sum(n * (n - 1) / 2.0) AS ni FROM (SELECT sum(n) AS n FROM c GROUP BY a)),
  k AS (SELECT sum(n * (n - 1) / 2.0) AS nj FROM (SELECT sum(n) AS n FROM c GROUP BY b)) SELECT n::BIGINT AS n, round((n * (n - 1) / 2.0 + 2 * nij - ni - nj) / (n * (n - 1) / 2.0), 9) AS rand FROM t, r, k""", "rand_index")(lambda spark, sf: cluster.rand_index(view(spark, sf, "emb").select("label", (F.col("series_id") % 7).alias("cluster"))).select("n", F.round("rand", 9).alias("rand")))


@query(f"""WITH a AS ({kernel_sql('supp_month', 5.0, where='true')}), b AS ({kernel_sql('supp_month', 10.0, where='true')})
  SELECT round(sqrt(sum(pow(a.sim - b.sim, 2))), 5) AS error, round(sqrt(sum(pow(a.sim - b.sim, 2)) / sum(pow(a.sim, 2))), 6) AS relative FROM a JOIN b USING (i, j)""")
def frobenius_error(spark, sf):
    x = z(spark, sf, "supp_month")
    a, b = (pairs.block_similarity(x, x, Kernel("shift", {"gamma": g})) for g in (5.0, 10.0))
    return measures.frobenius_pairs(a, b).select(F.round("error", 5).alias("error"), F.round("relative", 6).alias("relative"))


