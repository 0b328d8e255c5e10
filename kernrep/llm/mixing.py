"""Mixing sources to target weights (operator 4): hierarchical token budgets over a domain-language-source tree.

A node's budget is shared among its children by weight. A child can take no more than its capacity (its tokens times the
epochs allowed); what it can't take goes to its siblings by weight, and only what all children together can't take has
been given to the node's own siblings one level up, because capacities are summed from the leaves first. A leaf then takes
whole epochs of its documents and the prefix of one more epoch, whose order is seeded by (seed, epoch, document).

The share of the siblings is the exact water level, found with windows over the tree's nodes (never over documents):
children fill up in the order of capacity / weight. The prefix of a leaf is narrowed down: by the token counts of its md5
buckets, then of the documents' places in the one bucket that holds the end, then of row hashes of that one place, and
only then by a running sum over rows. So neither a leaf with a third of all rows nor an id that so many rows share is a single task.

Null tree columns are a value of their own (the string ``null``); null text has no tokens; documents without tokens are kept
as often as whole epochs are, and in the last one where the prefix reaches them. The document in which the prefix ends has
the number of its tokens before the end in ``cut``; as a whole document it is taken if at least half of its tokens fit. Weights not
given are 1; weight 0 takes nothing. Rows that repeat are told apart by a row hash and, where they are wholly
equal, ordered arbitrarily but alike. Columns that aren't named are not read, so none can clash. Very long texts: only their
number of tokens is kept. Empty table: no rows.
"""

from __future__ import annotations

from collections.abc import Mapping, Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from .common import cut

BUCKET_DIGITS = 3

#: Leaves of a plan that is broadcast; documents meet a larger one dealt by leaf and salt, so that a hot leaf is never one task.
BROADCAST_LEAVES, SALTS = 100_000, 64


def words(text: Column) -> Column:
    """Number of white-space separated words; null has none."""
    return F.coalesce(F.regexp_count(text, F.lit(r"[^ \t\n\x0B\f\r]+")), F.lit(0)).cast("long")


def budgets(leaves: DataFrame, levels: Sequence[str], total: float, weights: Mapping[str, Mapping[str, float]], epochs: int) -> DataFrame:
    """leaves(*levels, tokens) with budget double: what each leaf gets of total tokens."""

    def weight(level: str) -> Column:
        given = weights.get(level, {})
        w = F.lit(1.0)
        for k in sorted(given):
            w = F.when(F.col(level) == k, F.lit(float(given[k]))).otherwise(w)
        return w

    nodes = {len(levels): leaves.withColumn("capacity", F.col("tokens").cast("double") * epochs)}
    for k in range(len(levels), 0, -1):
        nodes[k] = nodes[k].withColumn("capacity", F.when(weight(levels[k - 1]) > 0, F.col("capacity")).otherwise(0.0))
        nodes[k - 1] = nodes[k].groupBy(*levels[: k - 1]).agg(F.sum("capacity").alias("capacity"))
    most = nodes[0].first()
    given: float | DataFrame = min(total, (most["capacity"] if most else None) or 0.0)
    for k in range(1, len(levels) + 1):
        name = levels[k - 1]
        own = nodes[k].withColumn("__w", weight(name))
        own = own.join(given, list(levels[: k - 1])) if k > 1 else own.withColumn("__b", F.lit(float(given)))
        ratio = F.when(F.col("__w") > 0, F.col("capacity") / F.col("__w")).otherwise(0.0)
        among = W.partitionBy(*levels[: k - 1]).orderBy("__r", name)
        upto = among.rowsBetween(W.unboundedPreceding, 0)
        after = among.rowsBetween(1, W.unboundedFollowing)
        own = own.withColumn("__r", ratio)
        own = own.withColumn("__full", F.sum("capacity").over(upto)).withColumn("__open", F.coalesce(F.sum("__w").over(after), F.lit(0.0)))
        own = own.withColumn("__sated", F.col("__full") + F.col("__r") * F.col("__open") <= F.col("__b"))
        every = W.partitionBy(*levels[: k - 1])
        taken = F.coalesce(F.sum(F.when(F.col("__sated"), F.col("capacity"))).over(every), F.lit(0.0))
        left = F.coalesce(F.sum(F.when(~F.col("__sated"), F.col("__w"))).over(every), F.lit(0.0))
        level = F.when(left > 0, (F.col("__b") - taken) / left).otherwise(0.0)
        own = own.withColumn("__g", F.when(F.col("__sated"), F.col("capacity")).otherwise(F.least("capacity", F.col("__w") * level)))
        given = own.select(*levels[:k], F.col("__g").alias("__b"))
        last = own
    return last.select(*levels, "tokens", F.col("__g").alias("budget"))


def _with_plan(docs: DataFrame, plan: DataFrame, names: Sequence[str]) -> DataFrame:
    """docs (checkpointed, so that places in its partitions stand) with their leaf's row of plan, never dealt by the leaf alone."""
    if plan.limit(BROADCAST_LEAVES + 1).count() <= BROADCAST_LEAVES:
        return docs.join(F.broadcast(plan), list(names))
    salted = docs.withColumn("__salt", F.pmod(F.monotonically_increasing_id(), F.lit(SALTS)))
    every = plan.withColumn("__salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(SALTS - 1).cast("long"))))
    return salted.join(every, [*names, "__salt"]).drop("__salt")


def choose(
    df: DataFrame, levels: Sequence[tuple[str, Column]], weights: Mapping[str, Mapping[str, float]], share: float = 1.0, epochs: int = 4, seed: int = 7,
    id_col: str = "doc_id", tokens: Column | None = None, row: Column | None = None,
) -> DataFrame:
    """One row per row of df: __id, __row, the levels, __tokens, copies (how many times the mixture takes it), epoch, place, cut.

    levels: names and expressions from the root down; share: the mixture's tokens as a part of all tokens; row: tells apart
    rows of one id (hash of text by default). epoch: the number of the leaf's last, partial epoch; place: where the document
    stands in that epoch's order; cut: tokens of the document in which the prefix ends, null for all others.
    """
    names = [n for n, _ in levels]
    docs = cut(
        df.select(
            F.col(id_col).alias("__id"),
            (F.xxhash64("text") if row is None else row).alias("__row"),
            *(F.coalesce(e.cast("string"), F.lit("null")).alias(n) for n, e in levels),
            (words(F.col("text")) if tokens is None else tokens).alias("__tokens"),
        )
    )
    leaves = docs.groupBy(*names).agg(F.sum("__tokens").alias("tokens"))
    every = leaves.agg(F.sum("tokens").alias("t")).first()["t"] or 0
    plan = budgets(leaves, names, float(every) * share, weights, epochs)
    whole = F.when(F.col("tokens") > 0, F.floor(F.col("budget") / F.col("tokens") + 1e-9)).otherwise(0).cast("long")
    plan = cut(plan.select(*names, whole.alias("whole"), F.round(F.col("budget") - whole * F.col("tokens")).cast("long").alias("rest")))
    place = F.md5(F.concat_ws(":", F.lit(str(seed)), F.col("whole").cast("string"), F.coalesce(F.col("__id").cast("string"), F.lit("null"))))
    left = _with_plan(docs, plan, names).withColumn("__place", place).withColumn("__before", F.lit(0).cast("long"))
    parts = []
    # each step's groups stand in the order of (place, row); a leaf's end lies in one of them, and only that one goes on
    for k, group in enumerate((F.substring("__place", 1, BUCKET_DIGITS), F.col("__place"), F.shiftright("__row", 52))):
        left = left.withColumn("__group", group)
        sums = left.groupBy(*names, "__group").agg(F.sum("__tokens").alias("__t"))
        upto = W.partitionBy(*names).orderBy("__group").rowsBetween(W.unboundedPreceding, -1)
        starts = sums.select(*names, "__group", "__t", F.coalesce(F.sum("__t").over(upto), F.lit(0)).alias("__more"))
        left = left.join(starts, [*names, "__group"]).withColumn("__before", F.col("__before") + F.col("__more"))
        sure, never = F.col("__before") + F.col("__t") <= F.col("rest"), F.col("__before") >= F.col("rest")
        parts.append(left.where(sure | never).withColumn("extra", sure.cast("long")).withColumn("__ends", F.lit(False)).drop("__group", "__t", "__more"))
        left = left.where(~sure & ~never).drop("__group", "__t", "__more")
        left = cut(left) if k == 0 else left
    inside = W.partitionBy(*names).orderBy("__place", "__row").rowsBetween(W.unboundedPreceding, -1)
    left = left.withColumn("__before", F.col("__before") + F.coalesce(F.sum("__tokens").over(inside), F.lit(0)))
    fits = F.col("rest") - F.col("__before")
    parts.append(left.withColumn("extra", (fits >= F.greatest(F.lit(1), F.col("__tokens") / 2)).cast("long")).withColumn("__ends", F.lit(True)))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    out = out.withColumn("cut", F.when(F.col("__ends") & (fits > 0) & (fits < F.col("__tokens")), fits))
    return out.select("__id", "__row", *names, "__tokens", (F.col("whole") + F.col("extra")).alias("copies"), F.col("whole").alias("epoch"), F.col("__place").alias("place"), "cut")


def taken(df: DataFrame, mixed: DataFrame, id_col: str = "doc_id", row: Column | None = None) -> DataFrame:
    """Rows of df that a mixture of one epoch takes, with df's columns, decided by id and row hash: as many of rows that repeat as are taken."""
    key = {"__mix_id": F.col(id_col), "__mix_row": F.xxhash64("text") if row is None else row}
    counts = mixed.groupBy("__id", "__row").agg(F.count("*").alias("__n"), F.count_if(F.col("copies") > 0).alias("__k")).where("__k > 0")
    counts = cut(counts)
    same = F.col("__mix_id").eqNullSafe(F.col("__id")) & (F.col("__mix_row") == F.col("__row"))
    keyed, columns = df.withColumns(key), [F.col(f"`{c}`") for c in df.columns]
    out = keyed.join(counts.where("__k = __n"), same, "left_semi").select(columns)
    some = counts.where("__k < __n")
    if some.isEmpty():
        return out
    nth = F.row_number().over(W.partitionBy("__id", "__row").orderBy(F.lit(0)))
    return out.unionAll(keyed.join(some, same).withColumn("__nth", nth).where("__nth <= __k").select(columns))
