"""Series views on the given tables: (series_id, values, label, split), each with its SQL for the oracle.

A view aggregates by (series, position) first, so that a series is put together from one number a position.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.series import resample
from .tables import table

#: Points of each view.
LENGTH = {"emb": 64, "user_day": 24, "user_month": 30, "user_hour": 720, "supp_month": 83, "part_month": 83, "cust_month": 80, "doc_words": 64, "bench_words": 64, "planted": 64, "walk": 64, "page_runs": 1024}


def dense(df: DataFrame, key: Column, pos: Column, value: Column, m: int) -> DataFrame:
    """(series_id, values): sums by position, 0 where there is none."""
    cells = df.select(key.cast("long").alias("series_id"), pos.cast("int").alias("pos"), value.cast("double").alias("v")).where(F.col("pos").between(0, m - 1))
    cells = cells.groupBy("series_id", "pos").agg(F.sum("v").alias("v"))
    by = cells.groupBy("series_id").agg(F.map_from_entries(F.collect_list(F.struct("pos", "v"))).alias("at"))
    return by.select("series_id", F.transform(F.sequence(F.lit(0), F.lit(m - 1)), lambda p: F.coalesce(F.element_at("at", p), F.lit(0.0))).alias("values"))


def _done(df: DataFrame, label: Column | None = None) -> DataFrame:
    return df.select(
        F.col("series_id").cast("long").alias("series_id"), "values", (F.lit(None) if label is None else label).cast("int").alias("label"),
        F.when(F.col("series_id") % 5 == 0, "test").otherwise("train").alias("split"),
    )


def _doubles(c: str = "embedding") -> Column:
    return F.transform(c, lambda x: x.cast("double"))


def _months(c: str) -> Column:
    return (F.year(c) - 1995) * 12 + F.month(c) - 1


def emb(spark, sf):
    return _done(table(spark, sf, "embeddings").select(F.col("vec_id").alias("series_id"), _doubles().alias("values"), "label"), F.col("label"))


def _index(values: DataFrame, c: str) -> DataFrame:
    """(c, label): alphabetical number of each distinct value."""
    every = values.agg(F.array_sort(F.collect_set(c)).alias("all"))
    return every.select(F.posexplode("all").alias("label", c))


def user_day(spark, sf):
    e = table(spark, sf, "events").withColumn("k", F.col("user_id") * 100 + F.date_diff(F.to_date("ts"), F.lit("2024-01-01").cast("date")))
    s = dense(e, F.col("k"), F.hour("ts"), F.col("value"), 24)
    counts = e.groupBy(F.col("k").alias("series_id"), "event_type").count()
    top = counts.groupBy("series_id").agg(F.min_by("event_type", F.struct(-F.col("count"), "event_type")).alias("event_type"))
    labels = top.join(F.broadcast(_index(e, "event_type")), "event_type").select("series_id", "label")
    return _done(s.join(labels, "series_id"), F.col("label"))


def user_month(spark, sf):
    e = table(spark, sf, "events")
    return _done(dense(e, F.col("user_id"), F.date_diff(F.to_date("ts"), F.lit("2024-01-01").cast("date")), F.col("value"), 30))


def user_hour(spark, sf):
    e = table(spark, sf, "events")
    at = F.date_diff(F.to_date("ts"), F.lit("2024-01-01").cast("date")) * 24 + F.hour("ts")
    return _done(dense(e, F.col("user_id"), at, F.col("value"), 720))


def supp_month(spark, sf):
    s = dense(table(spark, sf, "lineitem"), F.col("l_suppkey"), _months("l_shipdate"), F.col("l_extendedprice") * (1 - F.col("l_discount")), 83)
    supplier = table(spark, sf, "supplier").join(table(spark, sf, "nation"), F.col("s_nationkey") == F.col("n_nationkey"))
    return _done(s.join(supplier.select(F.col("s_suppkey").alias("series_id"), F.col("n_regionkey").alias("label")), "series_id"), F.col("label"))


def part_month(spark, sf):
    s = dense(table(spark, sf, "lineitem"), F.col("l_partkey"), _months("l_shipdate"), F.col("l_quantity"), 83)
    part = table(spark, sf, "part").select(F.col("p_partkey").alias("series_id"), F.substring_index("p_brand", "#", -1).cast("int").alias("label"))
    return _done(s.join(part, "series_id"), F.col("label"))


def cust_month(spark, sf):
    s = dense(table(spark, sf, "orders"), F.col("o_custkey"), _months("o_orderdate"), F.col("o_totalprice"), 80)
    c = table(spark, sf, "customer")
    c = c.join(F.broadcast(_index(c, "c_mktsegment")), "c_mktsegment").select(F.col("c_custkey").alias("series_id"), "label")
    return _done(s.join(c, "series_id"), F.col("label"))


def word_lengths(df: DataFrame, key: str, text: str = "text") -> DataFrame:
    """(series_id, values) of ragged length: lengths of the words between spaces and line breaks."""
    words = F.filter(F.split(F.col(text), "[ \n]"), lambda w: w != "")
    return df.select(F.col(key).alias("series_id"), F.transform(words, lambda w: F.length(w).cast("double")).alias("values")).where(F.size("values") > 0)


def doc_words(spark, sf):
    s = resample(word_lengths(table(spark, sf, "documents"), "doc_id"), 64)
    lab = table(spark, sf, "labels").select(F.col("doc_id").alias("series_id"), F.col("quality").alias("label"))
    return _done(s.join(lab, "series_id", "left"), F.col("label"))


def bench_words(spark, sf):
    return _done(resample(word_lengths(table(spark, sf, "benchmark"), "item_id"), 64))


def conv_turns(spark, sf):
    """Ragged: lengths of a conversation's turns."""
    t = table(spark, sf, "conversations").groupBy(F.col("conv_id").alias("series_id"))
    t = t.agg(F.transform(F.array_sort(F.collect_list(F.struct("turn", F.length("text").alias("n")))), lambda x: x["n"].cast("double")).alias("values"))
    return _done(t)


def page_runs(spark, sf):
    """1 for characters inside of tags, 0 outside, of the first 1024 characters; pages that are shorter are left out."""
    p = table(spark, sf, "pages").where(F.length("html") >= 1024).select(F.col("page_id").alias("series_id"), F.split(F.substring("html", 1, 1024), "").alias("c"))
    step = F.aggregate("c", F.struct(F.lit(0).alias("in"), F.array().cast("array<double>").alias("v")), lambda a, x: F.struct(
        F.when(x == "<", 1).when(x == ">", 0).otherwise(a["in"]).alias("in"),
        F.array_append(a["v"], F.when((x == "<") | (x == ">") | (a["in"] == 1), 1.0).otherwise(0.0)).alias("v")), lambda a: a["v"])
    return _done(p.select("series_id", step.alias("values")))


def shape_at(kind: Column, u: Column) -> Column:
    """One of five shapes on 0..63: box, triangle, sine, ramp up, ramp down."""
    inside = u.between(20, 35)
    box = F.when(inside, 1.0).otherwise(0.0)
    tri = F.greatest(F.lit(0.0), 1 - F.abs(u - 28) / 12)
    sine = 0.5 * F.sin(6 * F.pi() * u / 64)
    up, down = F.when(inside, (u - 20) / 15).otherwise(0.0), F.when(inside, (35 - u) / 15).otherwise(0.0)
    return F.when(kind == 0, box).when(kind == 1, tri).when(kind == 2, sine).when(kind == 3, up).otherwise(down)


def planted(spark, sf):
    e = table(spark, sf, "embeddings").select(F.col("vec_id").alias("series_id"), _doubles().alias("e"), (F.col("label") % 5).alias("label"))
    v = F.transform("e", lambda x, p: shape_at(F.col("label"), (p + 7 * F.col("series_id")) % 64) + 0.8 * x)
    return _done(e.select("series_id", v.alias("values"), "label"), F.col("label"))


def walk(spark, sf):
    e = table(spark, sf, "embeddings").select(F.col("vec_id").alias("series_id"), _doubles().alias("e"), "label")
    v = F.aggregate("e", F.array().cast("array<double>"), lambda a, x: F.array_append(a, x + F.coalesce(F.try_element_at(a, F.lit(-1)), F.lit(0.0))))
    return _done(e.select("series_id", v.alias("values"), "label"), F.col("label"))


VIEWS: dict[str, Callable[[SparkSession, str], DataFrame]] = {f.__name__: f for f in (emb, user_day, user_month, user_hour, supp_month, part_month, cust_month, doc_words, bench_words, conv_turns, page_runs, planted, walk)}
LABELLED = ("planted", "emb", "supp_month", "user_day")


def view(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return VIEWS[name](spark, sf_dir)


def _dense_sql(source: str, key: str, pos: str, value: str, m: int) -> str:
    return f"""SELECT series_id, list_transform(range(0, {m}), lambda p: coalesce(map_from_entries(list(row(pos, v)))[p], 0.0)) AS "values"
      FROM (SELECT {key} AS series_id, {pos} AS pos, sum({value})::DOUBLE AS v FROM {source} GROUP BY ALL) WHERE pos BETWEEN 0 AND {m - 1} GROUP BY series_id"""


_DAY = "date_diff('day', DATE '2024-01-01', ts::DATE)"
_MONTH = "((year({0}) - 1995) * 12 + month({0}) - 1)"
_WORDS = "list_filter(regexp_split_to_array({0}, '[ \\n]'), lambda w: w <> '')"


def _words_sql(source: str, key: str) -> str:
    return f"SELECT {key} AS series_id, list_transform({_WORDS.format('text')}, lambda w: length(w)::DOUBLE) AS \"values\" FROM {source} WHERE len({_WORDS.format('text')}) > 0"


def resample_sql(ragged: str, m: int) -> str:
    at = f"(p * (len(v) - 1) / {m - 1}.0)"
    return f"""SELECT series_id, list_transform(range(0, {m}), lambda p: v[floor({at})::INT + 1] * (1 - ({at} - floor({at}))) +
      v[least(floor({at})::INT + 2, len(v))] * ({at} - floor({at}))) AS "values" FROM (SELECT series_id, "values" AS v FROM ({ragged}))"""


_SHAPE = """CASE label WHEN 0 THEN (CASE WHEN u BETWEEN 20 AND 35 THEN 1.0 ELSE 0.0 END)
  WHEN 1 THEN greatest(0.0, 1 - abs(u - 28) / 12.0) WHEN 2 THEN 0.5 * sin(6 * pi() * u / 64)
  WHEN 3 THEN (CASE WHEN u BETWEEN 20 AND 35 THEN (u - 20) / 15.0 ELSE 0.0 END)
  ELSE (CASE WHEN u BETWEEN 20 AND 35 THEN (35 - u) / 15.0 ELSE 0.0 END) END"""

#: (series_id, values) of each view in DuckDB's SQL.
VIEW_SQL = {
    "emb": 'SELECT vec_id AS series_id, embedding::DOUBLE[] AS "values" FROM embeddings',
    "user_day": _dense_sql("events", f"user_id * 100 + {_DAY}", "hour(ts)", "value", 24),
    "user_month": _dense_sql("events", "user_id", _DAY, "value", 30),
    "user_hour": _dense_sql("events", "user_id", f"{_DAY} * 24 + hour(ts)", "value", 720),
    "supp_month": _dense_sql("lineitem", "l_suppkey", _MONTH.format("l_shipdate"), "l_extendedprice * (1 - l_discount)", 83),
    "part_month": _dense_sql("lineitem", "l_partkey", _MONTH.format("l_shipdate"), "l_quantity", 83),
    "cust_month": _dense_sql("orders", "o_custkey", _MONTH.format("o_orderdate"), "o_totalprice", 80),
    "doc_words": resample_sql(_words_sql("documents", "doc_id"), 64),
    "bench_words": resample_sql(_words_sql("benchmark", "item_id"), 64),
    "conv_turns": 'SELECT conv_id AS series_id, list(length(text)::DOUBLE ORDER BY turn) AS "values" FROM conversations GROUP BY conv_id',
    "page_runs": """SELECT page_id AS series_id, list(CASE WHEN c = '<' OR c = '>' OR last_mark = '<' THEN 1.0 ELSE 0.0 END ORDER BY p) AS "values" FROM
      (SELECT page_id, p, c, last_value(CASE WHEN c IN ('<', '>') THEN c END IGNORE NULLS) OVER (PARTITION BY page_id ORDER BY p ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS last_mark FROM
        (SELECT page_id, unnest(range(1, 1025)) AS p, substring(html, unnest(range(1, 1025)), 1) AS c FROM pages WHERE length(html) >= 1024)) GROUP BY page_id""",
    "planted": f"""SELECT series_id, list({_SHAPE} + 0.8 * x ORDER BY p) AS "values" FROM (SELECT vec_id AS series_id, label % 5 AS label, p, (p + 7 * vec_id) % 64 AS u, embedding[p + 1]::DOUBLE AS x
      FROM embeddings, (SELECT unnest(range(0, 64)) AS p)) GROUP BY series_id""",
    "walk": """SELECT series_id, list(w ORDER BY p) AS "values" FROM (SELECT vec_id AS series_id, p, sum(embedding[p + 1]::DOUBLE) OVER (PARTITION BY vec_id ORDER BY p) AS w
      FROM embeddings, (SELECT unnest(range(0, 64)) AS p)) GROUP BY series_id""",
}
