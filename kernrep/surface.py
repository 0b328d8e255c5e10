"""Queries of the surrounding operators: build, label, join and report series. Each has its DuckDB SQL beside it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from .functions import sql as sqlfuncs
from .session import fresh_path
from .sources.tables import table

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    """Register a function f(t, spark, sf) under its name; t(name) reads a table."""

    def add(f):
        key = name or f.__name__

        def run(spark: SparkSession, sf_dir: str) -> DataFrame:
            return f(lambda n: table(spark, sf_dir, n), spark, sf_dir)

        QUERIES[key] = run
        if sql:
            SQL[key] = sql
        return f

    return add


def money(c) -> F.Column:
    """Exact sums of cents, as a double at the end."""
    c = F.col(c) if isinstance(c, str) else c
    return F.sum(c.cast("decimal(18,2)")).cast("double")


CENTS = "sum({0}::DECIMAL(18,2))::DOUBLE"

# sources and sinks


@query("SELECT l_orderkey, l_suppkey, l_quantity FROM lineitem")
def scan_parquet_pruned(t, spark, sf):
    return t("lineitem").select("l_orderkey", "l_suppkey", "l_quantity")


@query("SELECT event_id, user_id, value FROM events WHERE ts::DATE = DATE '2024-01-05'")
def roundtrip_partitioned(t, spark, sf):
    path = fresh_path(spark, "events")
    t("events").withColumn("day", F.to_date("ts")).repartition("day").write.partitionBy("day").parquet(path)
    return spark.read.parquet(path).where("day = DATE '2024-01-05'").select("event_id", "user_id", "value")


@query("SELECT n_nationkey, n_name, n_regionkey, upper(n_name) AS again FROM nation")
def roundtrip_csv_json(t, spark, sf):
    a, b = fresh_path(spark, "csv"), fresh_path(spark, "json")
    n = t("nation")
    n.write.option("header", True).csv(a)
    spark.read.schema(n.schema).option("header", True).csv(a).withColumn("again", F.upper("n_name")).write.json(b)
    return spark.read.schema("n_nationkey int, n_name string, n_regionkey int, again string").json(b)


@query("SELECT c_mktsegment, count(*) AS n FROM customer GROUP BY 1")
def roundtrip_bucketed(t, spark, sf):
    import uuid

    name = f"bucketed_{uuid.uuid4().hex}"
    t("customer").write.bucketBy(4, "c_mktsegment").sortBy("c_custkey").option("path", fresh_path(spark, "bucketed")).saveAsTable(name)
    return spark.table(name).groupBy("c_mktsegment").agg(F.count("*").alias("n"))


@query("SELECT vec_id, label FROM embeddings WHERE label = 3")
def source_sql_file(t, spark, sf):
    return t("embeddings").where("label = 3").select("vec_id", "label")


# filters and projections


@query("SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem WHERE l_shipdate >= TIMESTAMP '1997-01-01' AND l_shipdate < TIMESTAMP '1998-01-01'")
def filter_range_month(t, spark, sf):
    at = F.col("l_shipdate")
    return t("lineitem").where((at >= F.lit("1997-01-01").cast("timestamp_ntz")) & (at < F.lit("1998-01-01").cast("timestamp_ntz"))).select("l_orderkey", "l_linenumber", "l_quantity")


@query("SELECT p_partkey, p_brand, p_type FROM part WHERE p_brand IN ('Brand#1', 'Brand#2', 'Brand#11') AND p_type LIKE '%O%' AND regexp_matches(p_name, '^[a-m]')")
def filter_in_like(t, spark, sf):
    return t("part").where(F.col("p_brand").isin("Brand#1", "Brand#2", "Brand#11") & F.col("p_type").like("%O%") & F.col("p_name").rlike("^[a-m]")).select("p_partkey", "p_brand", "p_type")


@query("SELECT d.doc_id, l.quality IS NOT DISTINCT FROM NULL AS open FROM documents d LEFT JOIN labels l USING (doc_id) WHERE l.quality IS NOT DISTINCT FROM NULL")
def filter_null_safe(t, spark, sf):
    j = t("documents").join(t("labels"), "doc_id", "left").select("doc_id", F.col("quality").eqNullSafe(F.lit(None)).alias("open"))
    return j.where("open")


@query("SELECT l_orderkey, l_linenumber, round(l_extendedprice * (1 - l_discount), 4) AS net, CASE WHEN l_discount >= 0.05 THEN 'high' WHEN l_discount > 0 THEN 'low' ELSE 'none' END AS class FROM lineitem")
def project_case_math(t, spark, sf):
    d = F.col("l_discount")
    return t("lineitem").select("l_orderkey", "l_linenumber", F.round(F.col("l_extendedprice") * (1 - d), 4).alias("net"), F.when(d >= 0.05, "high").when(d > 0, "low").otherwise("none").alias("class"))


# joins


@query("SELECT s_suppkey, n_name, r_name FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")
def join_inner_broadcast(t, spark, sf):
    n = F.broadcast(t("nation")), F.broadcast(t("region"))  # tables of a fixed size
    return t("supplier").join(n[0], F.col("s_nationkey") == F.col("n_nationkey")).join(n[1], F.col("n_regionkey") == F.col("r_regionkey")).select("s_suppkey", "n_name", "r_name")


@query(f"SELECT o_custkey, count(*) AS n, {CENTS.format('l_extendedprice')} AS total FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def join_inner_sortmerge(t, spark, sf):
    return t("lineitem").hint("merge").join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_custkey").agg(F.count("*").alias("n"), money("l_extendedprice").alias("total"))


@query(f"SELECT c_mktsegment, count(*) AS n, {CENTS.format('o_totalprice')} AS total FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
def join_shuffle_hash(t, spark, sf):
    return t("orders").join(t("customer").hint("shuffle_hash"), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n"), money("o_totalprice").alias("total"))


@query(f"""SELECT u.user_id, day, coalesce(v, 0) AS v FROM (SELECT DISTINCT user_id FROM events) u CROSS JOIN (SELECT unnest(range(0, 30)) AS day) d
  LEFT JOIN (SELECT user_id, date_diff('day', DATE '2024-01-01', ts::DATE) AS day, {CENTS.format('value')} AS v FROM events GROUP BY ALL) s USING (user_id, day)""")
def join_left_densify(t, spark, sf):
    e = t("events").withColumn("day", F.date_diff(F.to_date("ts"), F.lit("2024-01-01").cast("date")))
    grid = e.select("user_id").distinct().select("user_id", F.explode(F.sequence(F.lit(0), F.lit(29))).alias("day"))
    return grid.join(e.groupBy("user_id", "day").agg(money("value").alias("v")), ["user_id", "day"], "left").select("user_id", F.col("day").cast("long").alias("day"), F.coalesce("v", F.lit(0.0)).alias("v"))


@query("SELECT coalesce(l.doc_id, d.doc_id) AS doc_id, quality, n_chars FROM labels l FULL JOIN (SELECT doc_id, n_chars FROM documents WHERE n_chars > 1000) d ON l.doc_id = d.doc_id")
def join_full_outer(t, spark, sf):
    return t("labels").join(t("documents").where("n_chars > 1000").select("doc_id", "n_chars"), "doc_id", "outer").select("doc_id", "quality", "n_chars")


@query("SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)")
def join_semi_labelled(t, spark, sf):
    return t("documents").join(t("labels"), "doc_id", "left_semi").select("doc_id")


@query("SELECT doc_id FROM documents d WHERE NOT EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id)")
def join_anti_unlabelled(t, spark, sf):
    return t("documents").join(t("labels"), "doc_id", "left_anti").select("doc_id")


@query("SELECT a.vec_id AS a, b.vec_id AS b FROM embeddings a JOIN embeddings b ON a.vec_id < b.vec_id")
def join_cross_pairs(t, spark, sf):
    e = t("embeddings").select("vec_id")
    return e.select(F.col("vec_id").alias("a")).join(e.select(F.col("vec_id").alias("b")), F.col("a") < F.col("b"))


@query("SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a JOIN supplier b ON a.s_suppkey < b.s_suppkey AND abs(a.s_acctbal - b.s_acctbal) <= 50")
def join_theta_radius(t, spark, sf):
    """A radius join by cells of the radius' width: equal or neighbouring cells, then the exact condition."""
    s = t("supplier").select("s_suppkey", "s_acctbal", F.floor(F.col("s_acctbal") / 50).alias("cell"))
    a = s.select(F.col("s_suppkey").alias("a"), F.col("s_acctbal").alias("va"), F.explode(F.array(F.col("cell") - 1, F.col("cell"), F.col("cell") + 1)).alias("cell"))
    b = s.select(F.col("s_suppkey").alias("b"), F.col("s_acctbal").alias("vb"), "cell")
    return a.join(b, "cell").where((F.col("a") < F.col("b")) & (F.abs(F.col("va") - F.col("vb")) <= 50)).select("a", "b")


@query("SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id < b.event_id AND b.ts <= a.ts + INTERVAL 1 HOUR AND b.ts >= a.ts")
def join_range_bins(t, spark, sf):
    sec = F.unix_timestamp(F.col("ts").cast("timestamp"))
    e = t("events").select("event_id", "user_id", "ts", F.floor(sec / 3600).alias("bin"))
    a = e.select(F.col("event_id").alias("a"), "user_id", F.col("ts").alias("ta"), F.explode(F.array(F.col("bin"), F.col("bin") + 1)).alias("bin"))
    b = e.select(F.col("event_id").alias("b"), "user_id", F.col("ts").alias("tb"), "bin")
    near = F.col("tb").between(F.col("ta"), F.col("ta") + F.expr("INTERVAL '1' HOUR"))
    return a.join(b, ["user_id", "bin"]).where((F.col("a") < F.col("b")) & near).select("a", "b")


@query("SELECT l_orderkey, l_linenumber FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_shipdate >= o_orderdate AND l_shipdate <= o_orderdate + INTERVAL 30 DAY")
def join_interval_orders(t, spark, sf):
    j = t("lineitem").join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    return j.where(F.col("l_shipdate").between(F.col("o_orderdate"), F.col("o_orderdate") + F.expr("INTERVAL '30' DAY"))).select("l_orderkey", "l_linenumber")


@query("SELECT e.event_id, p.event_id AS previous FROM events e ASOF LEFT JOIN events p ON e.user_id = p.user_id AND e.ts > p.ts")
def join_asof_prev_event(t, spark, sf):
    both = t("events").select("event_id", "user_id", "ts")
    # the latest strictly earlier event: a row per (user, ts), then the last one before it
    at = both.groupBy("user_id", "ts").agg(F.max("event_id").alias("last"))
    prev = at.withColumn("previous", F.lag("last").over(W.partitionBy("user_id").orderBy("ts"))).select("user_id", "ts", "previous")
    return both.join(prev, ["user_id", "ts"]).select("event_id", "previous")


@query("SELECT o_orderkey, l_linenumber, l_extendedprice FROM orders, LATERAL (SELECT l_linenumber, l_extendedprice FROM lineitem WHERE l_orderkey = o_orderkey ORDER BY l_extendedprice DESC, l_linenumber LIMIT 3)")
def lateral_topn(t, spark, sf):
    o, line = t("orders").select("o_orderkey"), t("lineitem").select("l_orderkey", "l_linenumber", "l_extendedprice")
    best = line.where(F.col("l_orderkey") == F.col("o_orderkey").outer()).orderBy(F.desc("l_extendedprice"), "l_linenumber").limit(3)
    return o.lateralJoin(best).select("o_orderkey", "l_linenumber", "l_extendedprice")


# aggregates


@query(f"SELECT l_suppkey, year(l_shipdate) AS y, month(l_shipdate) AS m, {CENTS.format('l_extendedprice')} AS v FROM lineitem GROUP BY ALL")
def agg_hash_sum(t, spark, sf):
    return t("lineitem").groupBy("l_suppkey", F.year("l_shipdate").cast("long").alias("y"), F.month("l_shipdate").cast("long").alias("m")).agg(money("l_extendedprice").alias("v"))


@query("SELECT user_id, string_agg(event_id::VARCHAR, ',' ORDER BY ts, event_id) AS ids FROM events GROUP BY 1")
def agg_sort_collect(t, spark, sf):
    ordered = F.sort_array(F.collect_list(F.struct("ts", "event_id")))
    return t("events").groupBy("user_id").agg(F.array_join(F.transform(ordered, lambda x: x["event_id"].cast("string")), ",").alias("ids"))


@query("""SELECT user_id, round(avg(value), 6) + 0.0 AS mean, round(var_pop(value), 4) + 0.0 AS var, round(stddev_pop(value), 6) + 0.0 AS sd, round(corr(value, hour(ts)), 6) + 0.0 AS corr,
  round(regr_slope(value, hour(ts)), 6) + 0.0 AS slope FROM events GROUP BY 1""")
def agg_partial_final_stats(t, spark, sf):
    h = F.hour("ts").cast("double")
    r = lambda c, n, k=6: (F.round(c, k) + 0.0).alias(n)
    return t("events").groupBy("user_id").agg(r(F.avg("value"), "mean"), r(F.var_pop("value"), "var", 4), r(F.stddev_pop("value"), "sd"), r(F.corr("value", h), "corr"), r(F.regr_slope(F.col("value"), h), "slope"))


@query("SELECT ts::DATE::VARCHAR AS day, count(DISTINCT user_id) AS users, count(DISTINCT event_type) AS types FROM events GROUP BY 1")
def agg_distinct(t, spark, sf):
    return t("events").groupBy(F.to_date("ts").cast("string").alias("day")).agg(F.countDistinct("user_id").alias("users"), F.countDistinct("event_type").alias("types"))


@query("SELECT strftime(ts::DATE, '%Y-%m-%d') AS day, count(DISTINCT user_id) AS users, true AS near FROM events GROUP BY 1")
def agg_approx_distinct(t, spark, sf):
    """The sketch's estimate beside the exact number: within three of its standard deviations."""
    both = t("events").groupBy(F.to_date("ts").cast("string").alias("day")).agg(F.approx_count_distinct("user_id", 0.02).alias("about"), F.countDistinct("user_id").alias("users"))
    return both.select("day", "users", (F.abs(F.col("about") - F.col("users")) <= F.greatest(F.lit(1.0), 0.06 * F.col("users"))).alias("near"))


@query("SELECT event_type, round(quantile_cont(value, 0.5), 6) AS median, round(quantile_cont(value, 0.9), 6) AS p90 FROM events GROUP BY 1")
def agg_percentile(t, spark, sf):
    return t("events").groupBy("event_type").agg(F.round(F.percentile("value", F.lit(0.5)), 6).alias("median"), F.round(F.percentile("value", F.lit(0.9)), 6).alias("p90"))


@query("SELECT event_type, round(quantile_cont(value, 0.5), 4) AS median, round(quantile_cont(value, 0.9), 4) AS p90, true AS near FROM events GROUP BY 1")
def agg_approx_percentile(t, spark, sf):
    """The exact percentiles, and whether the sketch's stand at ranks that differ by a thousandth (and one row) at most."""
    e, q = t("events"), (0.5, 0.9)
    p = e.groupBy("event_type").agg(F.percentile_approx("value", list(q), 1000).alias("p"), *(F.percentile("value", F.lit(x)).alias(f"e{i}") for i, x in enumerate(q)))
    ranks = [F.count_if(c) for i in (0, 1) for c in (F.col("value") < F.col("p")[i], F.col("value") <= F.col("p")[i])]
    got = e.join(F.broadcast(p), "event_type").groupBy("event_type", "e0", "e1").agg(F.count("value").alias("n"), F.array(*ranks).alias("r"))  # a row a type
    slack = F.col("n") / 1000 + 1
    near = [(F.col("r")[2 * i] <= x * F.col("n") + slack) & (F.col("r")[2 * i + 1] >= x * F.col("n") - slack) for i, x in enumerate(q)]
    return got.select("event_type", F.round("e0", 4).alias("median"), F.round("e1", 4).alias("p90"), (near[0] & near[1]).alias("near"))


@query("""SELECT user_id, min(h) FILTER (v = top) AS peak, any_value(top) AS top FROM
  (SELECT *, max(v) OVER (PARTITION BY user_id) AS top FROM (SELECT user_id, hour(ts) AS h, sum(value::DECIMAL(18,2))::DOUBLE AS v FROM events GROUP BY ALL)) GROUP BY 1""")
def agg_min_by_max_by(t, spark, sf):
    h = t("events").groupBy("user_id", F.hour("ts").cast("long").alias("h")).agg(money("value").alias("v"))
    return h.groupBy("user_id").agg(F.max_by("h", F.struct("v", -F.col("h"))).alias("peak"), F.max("v").alias("top"))


REVENUE = "lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


def revenue(t):
    n = t("nation").join(t("region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return t("lineitem").join(t("supplier"), F.col("l_suppkey") == F.col("s_suppkey")).join(F.broadcast(n), F.col("s_nationkey") == F.col("n_nationkey"))


@query(f"SELECT r_name, n_name, {CENTS.format('l_extendedprice')} AS v FROM {REVENUE} GROUP BY GROUPING SETS ((r_name), (n_name), ())")
def agg_grouping_sets(t, spark, sf):
    return revenue(t).groupingSets([[F.col("r_name")], [F.col("n_name")], []], F.col("r_name"), F.col("n_name")).agg(money("l_extendedprice").alias("v"))


@query(f"SELECT r_name, l_returnflag, {CENTS.format('l_extendedprice')} AS v FROM {REVENUE} GROUP BY CUBE (r_name, l_returnflag)")
def agg_cube(t, spark, sf):
    return revenue(t).cube("r_name", "l_returnflag").agg(money("l_extendedprice").alias("v"))


@query(f"SELECT r_name, n_name, {CENTS.format('l_extendedprice')} AS v FROM {REVENUE} GROUP BY ROLLUP (r_name, n_name)")
def agg_rollup(t, spark, sf):
    return revenue(t).rollup("r_name", "n_name").agg(money("l_extendedprice").alias("v"))


HOURS = [0, 6, 12, 18]


@query("SELECT user_id, " + ", ".join(f"sum(CASE WHEN hour(ts) = {h} THEN value::DECIMAL(18,2) END)::DOUBLE AS h{h}" for h in HOURS) + " FROM events WHERE hour(ts) IN (0, 6, 12, 18) GROUP BY 1")
def agg_pivot(t, spark, sf):
    e = t("events").where(F.hour("ts").isin(*HOURS)).withColumn("h", F.concat(F.lit("h"), F.hour("ts")))
    return e.groupBy("user_id").pivot("h", [f"h{h}" for h in HOURS]).agg(money("value"))


@query("SELECT s_suppkey, field, v FROM (SELECT s_suppkey, s_acctbal AS balance, s_nationkey::DOUBLE AS nation FROM supplier) UNPIVOT (v FOR field IN (balance, nation))")
def agg_unpivot(t, spark, sf):
    s = t("supplier").select("s_suppkey", F.col("s_acctbal").alias("balance"), F.col("s_nationkey").cast("double").alias("nation"))
    return s.unpivot("s_suppkey", ["balance", "nation"], "field", "v")


@query(f"SELECT user_id, sum(CASE WHEN event_type = 'error' THEN value::DECIMAL(18,2) END)::DOUBLE AS errors, count(*) FILTER (value > 50) AS large FROM events GROUP BY 1")
def agg_filter_clause(t, spark, sf):
    return t("events").groupBy("user_id").agg(money(F.when(F.col("event_type") == "error", F.col("value"))).alias("errors"), F.count_if(F.col("value") > 50).alias("large"))


@query("SELECT l_suppkey, v FROM (SELECT l_suppkey, sum(l_extendedprice::DECIMAL(18,2)) AS s, sum(l_extendedprice::DECIMAL(18,2))::DOUBLE AS v FROM lineitem GROUP BY 1) WHERE v > (SELECT avg(v) FROM (SELECT sum(l_extendedprice::DECIMAL(18,2))::DOUBLE AS v FROM lineitem GROUP BY l_suppkey))")
def agg_having(t, spark, sf):
    s = t("lineitem").groupBy("l_suppkey").agg(money("l_extendedprice").alias("v"))
    return s.where(F.col("v") > s.agg(F.avg("v").alias("a")).select("a").scalar())


# windows


@query("""SELECT s_suppkey, row_number() OVER w AS rn, rank() OVER r AS rk, dense_rank() OVER r AS dr, round(percent_rank() OVER r, 6) AS pr, round(cume_dist() OVER r, 6) AS cd, ntile(4) OVER w AS nt
  FROM supplier WINDOW w AS (PARTITION BY s_nationkey ORDER BY s_acctbal, s_suppkey), r AS (PARTITION BY s_nationkey ORDER BY s_acctbal)""")
def win_rank_family(t, spark, sf):
    r = W.partitionBy("s_nationkey").orderBy("s_acctbal")
    w = W.partitionBy("s_nationkey").orderBy("s_acctbal", "s_suppkey")
    big = lambda c, n: c.cast("long").alias(n)
    return t("supplier").select("s_suppkey", big(F.row_number().over(w), "rn"), big(F.rank().over(r), "rk"), big(F.dense_rank().over(r), "dr"), F.round(F.percent_rank().over(r), 6).alias("pr"), F.round(F.cume_dist().over(r), 6).alias("cd"), big(F.ntile(4).over(w), "nt"))


def by_user():
    return W.partitionBy("user_id").orderBy("ts", "event_id")


@query("SELECT event_id, round(value - lag(value) OVER w, 6) + 0.0 AS back, round(lead(value) OVER w - value, 6) + 0.0 AS fore FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def win_lag_lead_diff(t, spark, sf):
    return t("events").select("event_id", (F.round(F.col("value") - F.lag("value").over(by_user()), 6) + 0.0).alias("back"), (F.round(F.lead("value").over(by_user()) - F.col("value"), 6) + 0.0).alias("fore"))


@query("SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING), 6) AS mean5 FROM events")
def win_rows_moving_avg(t, spark, sf):
    return t("events").select("event_id", F.round(F.avg("value").over(by_user().rowsBetween(-2, 2)), 6).alias("mean5"))


@query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch(ts)::BIGINT RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS n, sum(value::DECIMAL(18,2)) OVER (PARTITION BY user_id ORDER BY epoch(ts)::BIGINT RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW)::DOUBLE AS v FROM (SELECT *, ts AS t0 FROM events)")
def win_range_time(t, spark, sf):
    sec = F.round(F.expr("timestampdiff(MICROSECOND, TIMESTAMP_NTZ '2024-01-01 00:00:00', ts)") / 1e6).cast("long")
    w = W.partitionBy("user_id").orderBy("s").rangeBetween(-86400, 0)
    return t("events").withColumn("s", sec).select("event_id", F.count("*").over(w).alias("n"), F.sum(F.col("value").cast("decimal(18,2)")).over(w).cast("double").alias("v"))


@query("SELECT event_id, sum(value::DECIMAL(18,2)) OVER (PARTITION BY user_id ORDER BY ts, event_id)::DOUBLE AS upto, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) / count(*) OVER (PARTITION BY user_id) AS share FROM events")
def win_cumulative(t, spark, sf):
    w = W.partitionBy("user_id")
    run = by_user().rowsBetween(W.unboundedPreceding, 0)
    return t("events").select("event_id", F.sum(F.col("value").cast("decimal(18,2)")).over(run).cast("double").alias("upto"), (F.row_number().over(by_user()) / F.count("*").over(w)).alias("share"))


@query("SELECT DISTINCT user_id, ts::DATE::VARCHAR AS day, first_value(value) OVER w AS open, last_value(value) OVER w AS close, nth_value(value, 2) OVER w AS second FROM events WINDOW w AS (PARTITION BY user_id, ts::DATE ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def win_first_last_nth(t, spark, sf):
    e = t("events").withColumn("day", F.to_date("ts").cast("string"))
    w = W.partitionBy("user_id", "day").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    return e.select("user_id", "day", F.first("value").over(w).alias("open"), F.last("value").over(w).alias("close"), F.nth_value("value", 2).over(w).alias("second")).distinct()


@query("SELECT event_id, last_value(CASE WHEN value > 50 THEN value END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS known FROM events")
def win_locf(t, spark, sf):
    v = F.when(F.col("value") > 50, F.col("value"))
    return t("events").select("event_id", F.last(v, True).over(by_user().rowsBetween(W.unboundedPreceding, 0)).alias("known"))


# order, limits, sets


@query("SELECT s_suppkey, row_number() OVER (ORDER BY s_acctbal DESC, s_suppkey) AS place FROM supplier")
def sort_global(t, spark, sf):
    """A total order: ranges are sorted apart, a row's place is its range's start and its place inside."""
    s = t("supplier").select("s_suppkey", "s_acctbal").orderBy(F.desc("s_acctbal"), "s_suppkey").withColumn("part", F.spark_partition_id()).withColumn("seq", F.monotonically_increasing_id())
    sizes = s.groupBy("part").count()
    starts = sizes.alias("a").join(sizes.alias("b"), F.col("b.part") < F.col("a.part"), "left").groupBy(F.col("a.part").alias("part")).agg(F.coalesce(F.sum("b.count"), F.lit(0)).alias("start"))
    return s.join(F.broadcast(starts), "part").select("s_suppkey", (F.col("start") + F.row_number().over(W.partitionBy("part").orderBy("seq"))).cast("long").alias("place"))


@query("SELECT user_id, count(*) AS n FROM events GROUP BY 1")
def sort_within(t, spark, sf):
    e = t("events").repartition("user_id").sortWithinPartitions("user_id", "ts")
    return e.groupBy("user_id").agg(F.count("*").alias("n"))


@query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10")
def topk(t, spark, sf):
    return t("orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10)


@query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10 OFFSET 20")
def limit_offset(t, spark, sf):
    return t("orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(20).limit(10)


@query("SELECT s_nationkey, s_suppkey FROM supplier QUALIFY row_number() OVER (PARTITION BY s_nationkey ORDER BY s_acctbal DESC, s_suppkey) <= 3")
def topk_per_group(t, spark, sf):
    rn = F.row_number().over(W.partitionBy("s_nationkey").orderBy(F.desc("s_acctbal"), "s_suppkey"))
    return t("supplier").withColumn("rn", rn).where("rn <= 3").select("s_nationkey", "s_suppkey")


def halves(t):
    e = t("embeddings").select("vec_id", "label")
    return e.where("vec_id % 3 <> 0"), e.where("vec_id % 2 = 0")


A, B = "SELECT vec_id, label FROM embeddings WHERE vec_id % 3 <> 0", "SELECT vec_id, label FROM embeddings WHERE vec_id % 2 = 0"
LA, LB = "SELECT label FROM embeddings WHERE vec_id % 3 <> 0", "SELECT label FROM embeddings WHERE vec_id % 2 = 0"
query(f"{A} UNION ALL {B}", "set_union")(lambda t, s, d: halves(t)[0].union(halves(t)[1]))
query(f"SELECT vec_id, label, NULL::INT AS flag FROM ({A}) UNION ALL SELECT vec_id, label, 1 FROM ({B})", "set_union_by_name")(lambda t, s, d: halves(t)[0].unionByName(halves(t)[1].withColumn("flag", F.lit(1)), allowMissingColumns=True))
query(f"{A} INTERSECT {B}", "set_intersect")(lambda t, s, d: halves(t)[0].intersect(halves(t)[1]))
query(f"{LA} INTERSECT ALL {LB}", "set_intersect_all")(lambda t, s, d: halves(t)[0].select("label").intersectAll(halves(t)[1].select("label")))
query(f"{A} EXCEPT {B}", "set_except")(lambda t, s, d: halves(t)[0].subtract(halves(t)[1]))
query(f"{LA} EXCEPT ALL {LB}", "set_except_all")(lambda t, s, d: halves(t)[0].select("label").exceptAll(halves(t)[1].select("label")))
query("SELECT DISTINCT lang, source FROM documents", "distinct_rows")(lambda t, s, d: t("documents").select("lang", "source").dropDuplicates())

# strings, dates, mathematics


@query("SELECT doc_id, len(string_split(text, ' ')) AS words, length(string_split(text, ' ')[1]) AS first FROM documents")
def str_split_lengths(t, spark, sf):
    w = F.split("text", " ")
    return t("documents").select("doc_id", F.size(w).cast("long").alias("words"), F.length(w[0]).cast("long").alias("first"))


@query("SELECT page_id, regexp_extract(url, '^https?://([^/?#]+)', 1) AS host, regexp_replace(url, '[0-9]+', '#', 'g') AS shape FROM pages")
def str_regex(t, spark, sf):
    return t("pages").select("page_id", F.regexp_extract("url", "^https?://([^/?#]+)", 1).alias("host"), F.regexp_replace("url", "[0-9]+", "#").alias("shape"))


@query("SELECT p_partkey, concat_ws('-', lpad(p_partkey::VARCHAR, 6, '0'), upper(p_name), translate(p_type, 'AEIOU', '12345')) AS code FROM part")
def str_pad_concat(t, spark, sf):
    return t("part").select("p_partkey", F.concat_ws("-", F.lpad(F.col("p_partkey").cast("string"), 6, "0"), F.upper("p_name"), F.translate("p_type", "AEIOU", "12345")).alias("code"))


@query("SELECT vec_id, md5(vec_id::VARCHAR) AS h, (('0x' || md5('7:' || vec_id)[1:13])::BIGINT + 0.5::DOUBLE) / 4503599627370496 AS u FROM embeddings")
def str_hash_md5(t, spark, sf):
    i = F.col("vec_id").cast("string")
    u = (F.conv(F.substring(F.md5(F.concat(F.lit("7:"), i)), 1, 13), 16, 10).cast("double") + 0.5) / float(2**52)
    return t("embeddings").select("vec_id", F.md5(i).alias("h"), u.alias("u"))


@query("SELECT event_id, date_trunc('hour', ts)::VARCHAR AS h, dayofyear(ts) AS d, isodow(ts) AS w, month(ts) AS m FROM events")
def date_trunc_parts(t, spark, sf):
    big = lambda c, n: c.cast("long").alias(n)
    return t("events").select("event_id", F.date_format(F.date_trunc("hour", F.col("ts")), "yyyy-MM-dd HH:mm:ss").alias("h"), big(F.dayofyear("ts"), "d"), big(F.weekday("ts") + 1, "w"), big(F.month("ts"), "m"))


@query("SELECT o_orderkey, date_diff('day', DATE '1995-01-01', o_orderdate::DATE) AS days, (year(o_orderdate) - 1995) * 12 + month(o_orderdate) - 1 AS months FROM orders")
def date_diff_months(t, spark, sf):
    return t("orders").select("o_orderkey", F.date_diff(F.to_date("o_orderdate"), F.lit("1995-01-01").cast("date")).cast("long").alias("days"), ((F.year("o_orderdate") - 1995) * 12 + F.month("o_orderdate") - 1).cast("long").alias("months"))


@query("SELECT r_regionkey, unnest(generate_series(DATE '2024-01-01', DATE '2024-12-01', INTERVAL 1 MONTH))::DATE::VARCHAR AS day FROM region")
def date_sequence(t, spark, sf):
    s = F.sequence(F.lit("2024-01-01").cast("date"), F.lit("2024-12-01").cast("date"), F.expr("INTERVAL 1 MONTH"))
    return t("region").select("r_regionkey", F.explode(s).alias("day")).withColumn("day", F.col("day").cast("string"))


@query("SELECT s_suppkey, round(exp(-s_nationkey / 10.0::DOUBLE), 9) AS e, round(sin(s_nationkey), 9) AS s, round(log2(s_nationkey + 1), 9) AS l, round(pow(s_nationkey, 1.5), 6) AS p FROM supplier")
def math_exp_trig(t, spark, sf):
    k = F.col("s_nationkey")
    return t("supplier").select("s_suppkey", F.round(F.exp(-k / 10.0), 9).alias("e"), F.round(F.sin(k), 9).alias("s"), F.round(F.log2(k + 1), 9).alias("l"), F.round(F.pow(k, F.lit(1.5)), 6).alias("p"))


@query("SELECT s_suppkey, round(s_acctbal::DECIMAL(18,2), 1)::DOUBLE AS near, ceil(s_acctbal)::BIGINT AS up, floor(s_acctbal)::BIGINT AS down FROM supplier")
def math_round_bround(t, spark, sf):
    b = F.col("s_acctbal")
    return t("supplier").select("s_suppkey", F.round(b.cast("decimal(18,2)"), 1).cast("double").alias("near"), F.ceil(b).alias("up"), F.floor(b).alias("down"))


@query("SELECT vec_id, (7 * vec_id) % 64 AS shift, greatest(vec_id % 5, label) AS g FROM embeddings")
def math_modulo(t, spark, sf):
    return t("embeddings").select("vec_id", F.pmod(7 * F.col("vec_id"), F.lit(64)).alias("shift"), F.greatest(F.col("vec_id") % 5, F.col("label").cast("long")).alias("g"))


# arrays, maps, structs, JSON

E64 = "embedding::DOUBLE[]"


def doubles():
    return F.transform("embedding", lambda x: x.cast("double"))


@query(f"SELECT vec_id, round(list_sum(list_transform({E64}, lambda x: x * x)), 6) AS sq FROM embeddings")
def arr_transform_aggregate(t, spark, sf):
    return t("embeddings").select("vec_id", F.round(F.aggregate(F.transform(doubles(), lambda x: x * x), F.lit(0.0), lambda a, x: a + x), 6).alias("sq"))


@query(f"SELECT vec_id, round(list_sum(list_transform(list_zip({E64}, list_reverse({E64})), lambda z: (z[1] - z[2]) * (z[1] - z[2]))), 6) AS gap FROM embeddings")
def arr_zip_with(t, spark, sf):
    return t("embeddings").select("vec_id", F.round(F.aggregate(F.zip_with(doubles(), F.reverse(doubles()), lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda a, x: a + x), 6).alias("gap"))


@query("SELECT vec_id, len(list_filter(embedding, lambda x: x > 0.1)) AS high, len(list_filter(embedding, lambda x: x > 0.3)) > 0 AS some FROM embeddings")
def arr_filter_exists(t, spark, sf):
    return t("embeddings").select("vec_id", F.size(F.filter("embedding", lambda x: x > F.lit(0.1).cast("float"))).cast("long").alias("high"), F.exists("embedding", lambda x: x > F.lit(0.3).cast("float")).alias("some"))


@query("SELECT vec_id, len(embedding[1:10]) AS n, embedding[3]::DOUBLE AS third, embedding[-1]::DOUBLE AS last FROM embeddings")
def arr_slice_elem(t, spark, sf):
    return t("embeddings").select("vec_id", F.size(F.slice("embedding", 1, 10)).cast("long").alias("n"), F.element_at("embedding", 3).cast("double").alias("third"), F.element_at("embedding", -1).cast("double").alias("last"))


@query("SELECT vec_id, list_max(embedding)::DOUBLE AS hi, list_min(embedding)::DOUBLE AS lo, list_sort(embedding)[32]::DOUBLE AS mid FROM embeddings")
def arr_minmax_sort(t, spark, sf):
    return t("embeddings").select("vec_id", F.array_max("embedding").cast("double").alias("hi"), F.array_min("embedding").cast("double").alias("lo"), F.array_sort("embedding")[31].cast("double").alias("mid"))


@query("SELECT vec_id, unnest(range(0, 64)) AS pos, unnest(embedding)::DOUBLE AS v FROM embeddings")
def arr_posexplode(t, spark, sf):
    return t("embeddings").select("vec_id", F.posexplode("embedding").alias("pos", "v")).select("vec_id", F.col("pos").cast("long").alias("pos"), F.col("v").cast("double").alias("v"))


@query("SELECT vec_id, len(list_concat(embedding, embedding)) AS n, list_concat(embedding, embedding)[65]::DOUBLE AS again FROM embeddings")
def arr_flatten_repeat(t, spark, sf):
    two = F.flatten(F.array_repeat("embedding", 2))
    return t("embeddings").select("vec_id", F.size(two).cast("long").alias("n"), two[64].cast("double").alias("again"))


@query("SELECT vec_id, len(list_filter(embedding, lambda x: abs(x) > 0.2)) AS bins FROM embeddings")
def map_build_transform(t, spark, sf):
    m = F.map_from_arrays(F.sequence(F.lit(0), F.lit(63)), doubles())
    kept = F.map_filter(F.transform_values(m, lambda k, v: F.abs(v)), lambda k, v: v > 0.2)
    return t("embeddings").select("vec_id", F.size(kept).cast("long").alias("bins"))


@query("SELECT user_id, count(DISTINCT event_type) AS kinds, count(*) AS n FROM events GROUP BY 1")
def map_zip(t, spark, sf):
    c = t("events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    m = c.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    both = F.map_zip_with("m", "m", lambda k, a, b: (a + b) / 2)
    return m.select("user_id", F.size("m").cast("long").alias("kinds"), F.aggregate(F.map_values(both), F.lit(0.0), lambda a, x: a + x).cast("long").alias("n"))


@query("SELECT s_suppkey, s_nationkey AS nation, s_name AS name FROM supplier")
def struct_nested(t, spark, sf):
    s = t("supplier").select("s_suppkey", F.struct(F.col("s_nationkey").alias("nation"), F.struct(F.col("s_name").alias("name")).alias("who")).alias("meta"))
    return s.select("s_suppkey", "meta.nation", "meta.who.name")


@query("SELECT event_id, (props->>'k')::BIGINT AS k FROM events")
def json_get(t, spark, sf):
    return t("events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))


@query("SELECT event_id, (props->>'k')::BIGINT + 1 AS k, '{\"k\":' || ((props->>'k')::BIGINT + 1) || '}' AS j FROM events")
def json_from_to(t, spark, sf):
    e = t("events").select("event_id", (F.from_json("props", "k long")["k"] + 1).alias("k"))
    return e.withColumn("j", F.to_json(F.struct("k")))


# SQL: recursion, subqueries, the engine's functions

_POWER_SQL = """WITH RECURSIVE m AS (SELECT {total} AS aa, {cross} AS ab, {second} AS bb FROM lineitem), p(step, a, b) AS (SELECT 0, {one}, {one} UNION ALL
  SELECT step + 1, (aa * a + ab * b) / greatest(aa * a + ab * b, ab * a + bb * b), (ab * a + bb * b) / greatest(aa * a + ab * b, ab * a + bb * b) FROM p CROSS JOIN m WHERE step < 30)
  SELECT step, round(a, 9) AS a, round(b, 9) AS b FROM p"""


@query(_POWER_SQL.format(one="1.0::DOUBLE", total="sum((l_quantity * l_quantity)::BIGINT)::DOUBLE", cross="sum((l_quantity * l_linenumber)::BIGINT)::DOUBLE", second="sum((l_linenumber * l_linenumber)::BIGINT)::DOUBLE"))
def cte_recursive_power(t, spark, sf):
    """Power iteration on the matrix of products of two columns of lineitem, whole numbers that sum up exactly."""
    q, n = F.col("l_quantity"), F.col("l_linenumber")
    sums = t("lineitem").agg(*(F.sum(c.cast("long")).cast("double").alias(k) for c, k in ((q * q, "aa"), (q * n, "ab"), (n * n, "bb")))).first()
    aa, ab, bb = (f"CAST({v!r} AS DOUBLE)" for v in sums)
    x, y = f"({aa} * a + {ab} * b)", f"({ab} * a + {bb} * b)"
    return spark.sql(f"""WITH RECURSIVE p(step, a, b) AS (SELECT 0, CAST(1.0 AS DOUBLE), CAST(1.0 AS DOUBLE) UNION ALL
      SELECT step + 1, {x} / greatest({x}, {y}), {y} / greatest({x}, {y}) FROM p WHERE step < 30) SELECT step, round(a, 9) AS a, round(b, 9) AS b FROM p""")


@query("SELECT c_custkey FROM customer WHERE c_acctbal > (SELECT avg(c_acctbal::DECIMAL(18,2)) FROM customer)")
def subq_scalar(t, spark, sf):
    c = t("customer")
    return c.where(F.col("c_acctbal").cast("decimal(18,2)") > c.select(F.avg(F.col("c_acctbal").cast("decimal(18,2)"))).scalar()).select("c_custkey")


@query("SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > 400000)")
def subq_exists(t, spark, sf):
    o = t("orders").where((F.col("o_custkey") == F.col("c_custkey").outer()) & (F.col("o_totalprice") > 400000))
    return t("customer").where(o.exists()).select("c_custkey")


@query("SELECT s_suppkey FROM supplier s WHERE s_acctbal >= (SELECT max(s_acctbal) FROM supplier x WHERE x.s_nationkey = s.s_nationkey)")
def subq_in_correlated(t, spark, sf):
    s = t("supplier")
    s.createOrReplaceTempView("kernrep_supplier")
    return spark.sql("SELECT s_suppkey FROM kernrep_supplier s WHERE s_acctbal >= (SELECT max(x.s_acctbal) FROM kernrep_supplier x WHERE x.s_nationkey = s.s_nationkey)")


@query(f"SELECT vec_id, round(list_sum(list_transform(range(1, 5), lambda i: list_avg(({E64})[16 * (i - 1) + 1:16 * i]) * i)), 6) + 0.0 AS v FROM embeddings")
def udf_scalar_arrow(t, spark, sf):
    sqlfuncs.register(spark)
    t("embeddings").select("vec_id", doubles().alias("v")).createOrReplaceTempView("kernrep_emb")
    return spark.sql("SELECT vec_id, round(aggregate(transform(z, (x, i) -> x * (i + 1)), 0D, (a, x) -> a + x), 6) + 0.0 AS v FROM (SELECT vec_id, ts_paa(v, 4D) AS z FROM kernrep_emb)")


@query("SELECT label, round(var_pop(embedding[1]::DOUBLE), 9) AS v FROM embeddings GROUP BY 1")
def udf_grouped_agg(t, spark, sf):
    sqlfuncs.register(spark)
    t("embeddings").select("label", F.col("embedding")[0].cast("double").alias("x")).createOrReplaceTempView("kernrep_first")
    return spark.sql("SELECT label, round(ts_var(x), 9) AS v FROM kernrep_first GROUP BY label")


@query("""SELECT s AS lag, round(list_sum(list_transform(range(1, 65), lambda i: CASE WHEN i + s BETWEEN 1 AND 64 THEN a[(i + s)::INT] * b[i] ELSE 0.0 END)) / sqrt(list_sum(list_transform(a, lambda x: x * x)) * list_sum(list_transform(b, lambda x: x * x))), 6) + 0.0 AS ncc
  FROM (SELECT x.embedding::DOUBLE[] AS a, y.embedding::DOUBLE[] AS b FROM embeddings x, embeddings y WHERE x.vec_id = 0 AND y.vec_id = 1), (SELECT unnest(range(-63, 64)) AS s)""")
def udtf_lags(t, spark, sf):
    sqlfuncs.register(spark)
    t("embeddings").select("vec_id", doubles().alias("v")).createOrReplaceTempView("kernrep_emb")
    return spark.sql("SELECT CAST(lag AS BIGINT) AS lag, round(ncc, 6) + 0.0 AS ncc FROM (SELECT a.v AS x, b.v AS y FROM kernrep_emb a JOIN kernrep_emb b ON a.vec_id = 0 AND b.vec_id = 1), LATERAL ts_lags(x, y)")


@query("SELECT vec_id, 8 * w AS start, round(list_sum((embedding::DOUBLE[])[8 * w + 1:8 * w + 16]), 6) + 0.0 AS total FROM embeddings, (SELECT unnest(range(0, 7)) AS w)")
def udtf_windows(t, spark, sf):
    sqlfuncs.register(spark)
    t("embeddings").select("vec_id", doubles().alias("v")).createOrReplaceTempView("kernrep_emb")
    return spark.sql("SELECT vec_id, CAST(start AS BIGINT) AS start, round(aggregate(values, 0D, (a, x) -> a + x), 6) + 0.0 AS total FROM kernrep_emb, LATERAL ts_windows(v, 16, 8)")
