"""URL filtering by association rules (operator 10).

Labelled urls become sets of tokens of the whole host and path, each with a good or bad label. FP-growth finds the token sets
that enough bad pages hold: every frequent token has a shard with the distinct sets of more frequent tokens that it stands with,
and their counts; a task grows a shard by conditional counts alone. A set that a token doesn't make rarer is not grown on, nor one that
only bad pages hold: its longer rules would be no surer than shorter ones, and those are left out below. So long urls that many pages share,
whose tokens all stand together or one below the other, give few sets, and no token has to be left out to bound their number.
Of the rules that conclude the bad label those count that have enough confidence, rest on at least ``least_pages``
bad pages, and lie above the rate of bad labels among all labelled pages by Wilson's lower bound at ``Z`` standard deviations, so
that labels which don't depend on urls give no rules. Of two rules the longer one is kept only where its confidence is
higher (others would match nothing new). A url matches a rule that it holds all items of. The rules are indexed under their rarest item: a url's tokens find the rules listed under them, whose other items
are then checked.

Given rules come before mined ones: a rule of host and path fits its host and all subdomains, if the url's path starts with
the rule's path; of those that fit the longest wins (host and path together; ties: block). Null urls and urls without
``://`` have empty host and path, no tokens and the verdict allow. No labels: no mined rules. Repeated rows are judged each.
Very long urls are parsed whole and give all of their tokens. Only the id and url columns are read, so no other column can
clash. Empty table: no rows.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import cut

#: Standard deviations by which a rule's confidence must lie above the rate of bad labels: many rules are tried at once.
Z = 4.0


def host_and_path(url: Column) -> tuple[Column, Column]:
    """Host: after the first ``://`` up to /, ?, # or the end, A-Z lower-cased; path: from there up to ?, # or the end."""
    has = F.coalesce(F.instr(url, "://") > 0, F.lit(False))
    rest = F.expr("substring(__u, instr(__u, '://') + 3)")
    host = F.regexp_extract(rest, r"(?s)^([^/?#]*)", 1)
    path = F.regexp_extract(rest, r"(?s)^[^/?#]*([^?#]*)", 1)
    lower = F.translate(host, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    return F.when(has, lower).otherwise(""), F.when(has, path).otherwise("")


def tokens(host: str = "host", path: str = "path") -> Column:
    """Distinct items of a url: words of the host's labels as ``h:``, path segments as ``p:`` (digits as one class)."""
    cut_host = F.filter(F.split(F.col(host), r"[.:@]"), lambda x: x != "")
    cut_path = F.filter(F.split(F.col(path), "/"), lambda x: x != "")
    h = F.transform(cut_host, lambda x: F.concat(F.lit("h:"), x))
    p = F.transform(cut_path, lambda x: F.concat(F.lit("p:"), F.regexp_replace(x, "[0-9]+", "0")))
    return F.array_distinct(F.concat(h, p))


def parsed(df: DataFrame, id_col: str, url_col: str) -> DataFrame:
    """(id, host, path)."""
    u = df.select(F.col(id_col).alias("id"), F.col(url_col).cast("string").alias("__u"))
    host, path = host_and_path(F.col("__u"))
    return u.select("id", host.alias("host"), path.alias("path"))


def lower_bound(p: Column, n: Column, z: float) -> Column:
    """Wilson's lower bound of a rate p that was seen in n cases."""
    return (p + z * z / (2 * n) - z * F.sqrt(p * (1 - p) / n + z * z / (4 * n * n))) / (1 + z * z / n)


def grown(base: dict[tuple[int, ...], tuple[int, int]], suffix: tuple[int, ...], n: int, bad: int, least: float, emit: Callable) -> None:
    """emit(set, pages, bad pages) of suffix with more tokens, out of its base: what stands before it -> (pages, bad pages).

    Tokens are numbers, each base's in rising order. n, bad: pages that hold suffix.
    """
    if bad == n:
        return
    counts: dict[int, list[int]] = {}
    for items, (k, b) in base.items():
        for i in items:
            c = counts.setdefault(i, [0, 0])
            c[0] += k
            c[1] += b
    for i, (k, b) in counts.items():
        if b < least or k == n:
            continue
        emit((*suffix, i), k, b)
        under: dict[tuple[int, ...], tuple[int, int]] = {}
        for items, (x, y) in base.items():
            if i in items:
                head = items[: items.index(i)]
                p, q = under.get(head, (0, 0))
                under[head] = p + x, q + y
        grown(under, (*suffix, i), k, b, least, emit)


def grow(baskets: DataFrame, least: float, min_confidence: float) -> DataFrame:
    """(items, n, bad): sets of tokens that at least ``least`` bad pages hold, by FP-growth, without those that can't be the shortest of their rule. baskets(basket, items, bad)."""
    each = baskets.select("basket", "bad", F.explode("items").alias("item"))
    often = each.groupBy("item").agg(F.count_if("bad").alias("n")).where(F.col("n") >= least).orderBy(F.desc("n"), "item").collect()
    names = [r["item"] for r in often]
    ranks = baskets.sparkSession.createDataFrame(list(enumerate(names)), "rank int, item string")
    held = each.join(F.broadcast(ranks), "item").groupBy("basket").agg(F.array_sort(F.collect_list("rank")).alias("ranks"), F.first("bad").alias("bad"))
    held = held.groupBy("ranks").agg(F.count("*").alias("n"), F.count_if("bad").alias("bad"))
    at = held.select("ranks", "n", "bad", F.posexplode("ranks").alias("p", "last"))
    shards = at.select("last", F.expr("slice(ranks, 1, p)").alias("before"), "n", "bad").groupBy("last", "before").agg(F.sum("n").alias("n"), F.sum("bad").alias("bad"))

    def run(f: pd.DataFrame) -> pd.DataFrame:
        out = []

        def emit(found, n, bad):
            if bad >= min_confidence * n:
                out.append((sorted(names[i] for i in found), n, bad))

        last, n, bad = int(f["last"].iloc[0]), int(f["n"].sum()), int(f["bad"].sum())
        emit((last,), n, bad)
        grown({tuple(map(int, h)): (int(k), int(b)) for h, k, b in zip(f["before"], f["n"], f["bad"])}, (last,), n, bad, least, emit)
        return pd.DataFrame(out, columns=["items", "n", "bad"])

    return shards.groupBy("last").applyInPandas(run, "items array<string>, n long, bad long")


def mine(urls: DataFrame, labels: DataFrame, min_support: float, min_confidence: float, least_pages: int = 1, z: float = 0.0) -> DataFrame:
    """(items, confidence, support): rules from items to a bad label. urls(id, host, path); labels(id, bad boolean).

    least_pages: bad pages that a rule rests on; z: standard deviations of Wilson's bound over the rate of bad labels (0: no such test).
    """
    per_id = labels.where("id IS NOT NULL").groupBy("id").agg(F.max(F.coalesce("bad", F.lit(False))).alias("bad"))
    baskets = urls.join(per_id, "id").select(tokens().alias("items"), "bad").where(F.size("items") > 0)
    baskets = cut(baskets.withColumn("basket", F.monotonically_increasing_id()))
    n, n_bad = baskets.agg(F.count("*"), F.count_if("bad")).first()
    if not n_bad:
        return urls.sparkSession.createDataFrame([], "items array<string>, confidence double, support double")
    least = max(min_support, least_pages / n)
    rules = grow(baskets, (least - 1e-12) * n, min_confidence - 1e-12)
    rules = rules.select("items", (F.col("bad") / F.col("n")).alias("confidence"), (F.col("bad") / n).alias("support"))
    if z:
        rules = rules.where(lower_bound(F.col("confidence"), F.col("support") * n / F.col("confidence"), z) > n_bad / n)
    rules = cut(rules)
    short, long = rules.alias("s"), rules.alias("l")
    # a longer rule lists all of its items, so it meets every shorter one that it holds under that one's first item
    same = short.select("s.items", "s.confidence", F.element_at("s.items", 1).alias("item")).join(long.select(F.col("l.items").alias("more"), F.col("l.confidence").alias("high"), F.explode("l.items").alias("item")), "item")
    covered = same.where((F.size("items") < F.size("more")) & (F.size(F.array_except("items", "more")) == 0) & (F.col("confidence") >= F.col("high")))
    return rules.join(covered.select(F.col("more").alias("items")).distinct(), "items", "left_anti")


def matched(urls: DataFrame, rules: DataFrame) -> DataFrame:
    """(host, path) of urls that hold all items of a rule, by the inverted index. urls: distinct (host, path)."""
    counts = rules.select(F.explode("items").alias("item")).groupBy("item").agg(F.count("*").alias("n"))
    held = urls.select("host", "path", tokens().alias("items"))
    # under its rarest item among the rules, so that a common item lists few of them
    at = rules.select("items", F.explode("items").alias("item")).join(counts, "item").groupBy("items").agg(F.min(F.struct("n", "item")).alias("k"))
    index = at.select(F.col("k.item").alias("item"), F.col("items").alias("needs"))
    return held.withColumn("item", F.explode("items")).join(index, "item").where(F.size(F.array_except("needs", "items")) == 0).select("host", "path").distinct()


def given_rule(rules: Sequence[tuple[str, str, str]]) -> Column:
    """The longest fitting rule as a struct (rule, verdict), null if none. rules: (host, path with its slash, verdict)."""
    out = F.lit(None).cast("struct<rule:string,verdict:string>")
    for host, path, verdict in sorted(rules, key=lambda r: (len(r[0] + r[1]), r[2] == "block")):
        fits = ((F.col("host") == host) | F.col("host").endswith(f".{host}")) & F.col("path").startswith(path)
        out = F.when(fits, F.struct(F.lit(host + path).alias("rule"), F.lit(verdict).alias("verdict"))).otherwise(out)
    return out


def judge(
    df: DataFrame, labels: DataFrame, rules: Sequence[tuple[str, str, str]], id_col: str = "page_id", url_col: str = "url", min_support: float = 0.002, min_confidence: float = 0.6,
    least_pages: int = 20, z: float = Z,
) -> DataFrame:
    """One row per row of df: id_col, host, path, rule, verdict."""
    urls = parsed(df, id_col, url_col)
    mined = mine(urls, labels, min_support, min_confidence, least_pages, z)
    bad = matched(urls.select("host", "path").distinct(), mined).withColumn("bad", F.lit(True))
    got = urls.withColumn("given", given_rule(rules)).join(bad, ["host", "path"], "left")
    verdict = F.coalesce("given.verdict", F.when(F.col("bad"), "block").otherwise("allow"))
    return got.select(F.col("id").alias(id_col), "host", "path", F.col("given.rule").alias("rule"), verdict.alias("verdict"))
