"""Embedding near-duplicates by NN-descent (operator 7): threshold links inside a label.

Equal vectors of a label are one point with a weight. Each point keeps a list of its nearest points. Lists start from
neighbours in several orders of random-hyperplane bit strings, then rounds of local joins refine them: around every
point, its neighbours and those it is a neighbour of (as many as a list holds, the nearest) are compared with each
other, which are the neighbours' neighbours. Rounds stop when few lists change.

A list whose every entry passes the threshold is saturated: more links may lie beyond it. Links never leave a component of
the graph that the lists have found, so a saturated point's list is enlarged to all points of its component: these are
compared in tiles, and a tile sends on only how many links each saturated point has there, and the links of points that
aren't saturated. So no link of a crowded group is lost, none of its pairs is written out, no group is gathered in one task, and the
work doesn't depend on the rest of the table.

A bounded number of points, chosen by a hash, is compared with all points of their label as the audit. If it misses more than is
allowed, the search is repeated with lists of twice the length and twice the orders, and the links of all tries count; if the
last audit fails too, all points of a label are compared in tiles, which send on their links' components as stars.

Cosine is taken in double precision from the original components. Null labels, null or zero vectors, vectors with null
or non-finite components: no links. Labels of any type are compared as text. Rows that repeat (same id, same vector) are rows of
their own and link with each other. Very long vectors: memory of a tile grows with their length. Only the three named columns are read, so no
other can clash. Empty table: no rows.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import connected_components, cut

POINT = "pid long, label string, vec array<double>"
EDGE = "a long, b long, sim double"
TILE = 2048
#: Sizes of at most so many groups are broadcast; cosines this near the threshold are taken once more by one formula.
BROADCAST_ROWS, DOUBT = 100_000, 1e-9


def usable(vec: str) -> F.Column:
    v = F.col(vec)
    return (
        v.isNotNull()
        & F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
        & F.exists(v, lambda x: x != 0)
    )


def points(df: DataFrame, id_col: str, vec_col: str, label_col: str) -> tuple[DataFrame, DataFrame]:
    """(rows, points): rows(id, key), key null where nothing can link; points(pid, key, label, vec, weight, low)."""
    v = F.transform(F.col(vec_col), lambda x: x.cast("double"))
    rows = df.select(F.col(id_col).cast("long").alias("id"), F.col(label_col).cast("string").alias("label"), v.alias("vec"))
    fine = F.coalesce(usable("vec") & F.col("label").isNotNull(), F.lit(False))
    key = F.md5(F.concat_ws(",", F.lpad(F.length("label").cast("string"), 12, "0"), "label", F.col("vec").cast("array<string>")))
    rows = cut(rows.withColumn("key", F.when(fine, key)))
    pts = rows.where("key IS NOT NULL").groupBy("key").agg(F.min("id").alias("low"), F.count("*").alias("weight"), F.first("label").alias("label"), F.first("vec").alias("vec"))
    return rows.select("id", "key"), cut(pts.withColumn("pid", F.monotonically_increasing_id()))


def _unit(vecs) -> np.ndarray:
    x = np.array(list(vecs), dtype=np.float64)
    return x / np.linalg.norm(x / (s := np.abs(x).max(1, keepdims=True)), axis=1, keepdims=True) / s


def _rows(a, b, sim) -> pd.DataFrame:
    return pd.DataFrame({"a": np.asarray(a, np.int64), "b": np.asarray(b, np.int64), "sim": np.asarray(sim, np.float64)})


def _nearest(edges: DataFrame, k: int) -> DataFrame:
    """The k most similar distinct b of each a. An aggregate per (a, part) comes first, so that a hub is no single group."""
    best = F.expr(f"slice(sort_array(collect_set(struct(sim, b)), false), 1, {k})")
    part = edges.groupBy("a", F.pmod(F.xxhash64("b"), F.lit(8)).alias("part")).agg(best.alias("l")).select("a", F.explode("l").alias("e"))
    return part.select("a", "e.sim", "e.b").groupBy("a").agg(best.alias("l")).select("a", F.posexplode("l").alias("rank", "e")).select("a", "e.b", "e.sim", "rank")


def first_lists(pts: DataFrame, orders: int, window: int, seed: int) -> DataFrame:
    """Edges between points that stand near each other in an order by random-hyperplane bits.

    Each order sorts the points of the cluster by (order, label, bits) in ranges; a range's neighbours across its edge are
    found in the other orders and rounds.
    """
    bits = 48

    def keys(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rng = np.random.default_rng(seed)
        planes: np.ndarray | None = None
        for b in batches:
            if not len(b):
                continue
            groups: dict[int, list[int]] = {}
            vecs = b.column(2).to_pylist()
            for i, v in enumerate(vecs):
                groups.setdefault(len(v), []).append(i)
            for n, at in groups.items():
                rng = np.random.default_rng([seed, n])
                planes = rng.standard_normal((n, orders * bits))
                sign = (_unit([vecs[i] for i in at]) @ planes > 0).reshape(len(at), orders, bits)
                word = (sign * (1 << np.arange(bits - 1, -1, -1, dtype=np.int64))).sum(2)
                take = pa.array(np.repeat(at, orders))
                yield pa.RecordBatch.from_arrays([b.column(0).take(take), b.column(1).take(take), b.column(2).take(take), pa.array(np.tile(np.arange(orders), len(at)).astype(np.int32)), pa.array(word.reshape(-1))], names=["pid", "label", "vec", "tree", "word"])

    def near(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        last: pd.DataFrame | None = None
        for f in frames:
            f = pd.concat([last, f], ignore_index=True) if last is not None else f
            last = f.iloc[-window:]
            size = f["vec"].map(len).to_numpy()
            same = np.column_stack([f["tree"], pd.factorize(f["label"])[0], size])
            for n in np.unique(size):
                i = np.flatnonzero(size == n)
                x, pid, s = _unit(f["vec"].iloc[i]), f["pid"].to_numpy()[i], same[i]
                for w in range(1, window + 1):
                    ok = (s[w:] == s[:-w]).all(1) & (pid[w:] != pid[:-w]) if len(s) > w else np.zeros(0, bool)
                    sim = np.einsum("ij,ij->i", x[w:][ok], x[:-w][ok]) if ok.any() else []
                    if len(sim):
                        a, b = pid[w:][ok], pid[:-w][ok]
                        yield _rows(np.r_[a, b], np.r_[b, a], np.r_[sim, sim])

    keyed = pts.select("pid", "label", "vec").mapInArrow(keys, f"{POINT}, tree int, word long")
    return keyed.repartitionByRange("tree", "label", "word", "pid").sortWithinPartitions("tree", "label", "word", "pid").mapInPandas(near, EDGE)


def local_join(lists: DataFrame, pts: DataFrame, k: int) -> DataFrame:
    """Edges among the neighbours, in either direction, of each point: its neighbours' neighbours for everyone around it."""
    to = lists.select(F.col("a").alias("hub"), F.col("b").alias("pid"), "sim")
    of = _nearest(lists.select(F.col("b").alias("a"), F.col("a").alias("b"), "sim"), k).select(F.col("a").alias("hub"), F.col("b").alias("pid"), "sim")
    around = to.unionAll(of).select("hub", "pid").distinct()
    with_vec = around.join(pts.select("pid", "vec"), "pid").repartition("hub").sortWithinPartitions("hub")

    def join(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        last: pd.DataFrame | None = None

        def pairs(f: pd.DataFrame) -> Iterator[pd.DataFrame]:
            hub, pid = f["hub"].to_numpy(), f["pid"].to_numpy()
            starts = np.flatnonzero(np.r_[True, hub[1:] != hub[:-1]])
            a, b, s = [], [], []
            for i, j in zip(starts, [*starts[1:], len(hub)], strict=True):
                if j - i > 1:
                    g = np.dot(x := _unit(f["vec"].iloc[i:j]), x.T)
                    u, v = np.triu_indices(j - i, 1)
                    a.append(pid[i:j][u])
                    b.append(pid[i:j][v])
                    s.append(g[u, v])
            if a:
                a, b, s = map(np.concatenate, (a, b, s))
                e = _rows(np.r_[a, b], np.r_[b, a], np.r_[s, s]).drop_duplicates(["a", "b"])
                yield e.sort_values("sim", ascending=False).groupby("a").head(k)

        for f in frames:
            f = pd.concat([last, f], ignore_index=True) if last is not None else f
            if len(f):
                open_hub = f["hub"].to_numpy() == f["hub"].iloc[-1]
                last = f[open_hub]
                yield from pairs(f[~open_hub])
        if last is not None and len(last):
            yield from pairs(last)

    return with_vec.mapInPandas(join, EDGE)


_TALLY = "a long, b long, n long"


def tallied(asks: DataFrame, members: DataFrame, threshold: float, stars: bool = False) -> DataFrame:
    """Links from ``asks`` to ``members`` of their group, in tiles of about TILE by TILE, as rows (a, b, n).

    b null: a has links of weight n in a tile. Otherwise a is a member that wants its links, or with ``stars`` all
    linked points of a tile's component stand with its smallest one. asks: (g, pid, vec); members: (g, pid, vec, weight, wants).
    """
    sizes = members.groupBy("g").agg(F.count("*").alias("n")).join(asks.groupBy("g").agg(F.count("*").alias("m")), "g")
    plan = cut(sizes.select("g", F.ceil(F.col("n") / TILE).cast("int").alias("rows"), F.ceil(F.col("m") / TILE).cast("int").alias("cols")))
    plan = F.broadcast(plan) if plan.count() <= BROADCAST_ROWS else plan
    p = members.join(plan, "g").withColumn("r", F.pmod(F.xxhash64("pid"), F.col("rows")))
    q = asks.join(plan, "g").withColumn("c", F.pmod(F.xxhash64("pid", F.lit(1)), F.col("cols")))
    p = p.select("g", "r", F.explode(F.sequence(F.lit(0), F.col("cols") - 1)).alias("c"), "pid", "vec", "weight", "wants", F.lit(False).alias("asks"))
    q = q.select("g", F.explode(F.sequence(F.lit(0), F.col("rows") - 1)).alias("r"), F.col("c").cast("int").alias("c"), "pid", "vec", F.lit(0).cast("long").alias("weight"), F.lit(False).alias("wants"), F.lit(True).alias("asks"))

    def tile(f: pd.DataFrame) -> pd.DataFrame:
        out = [pd.DataFrame({"a": pd.Series(dtype="Int64"), "b": pd.Series(dtype="Int64"), "n": pd.Series(dtype="Int64")})]
        for _, g in f.groupby(f["vec"].map(len)):
            a, b = g[g["asks"]], g[~g["asks"]]
            if not len(a) or not len(b):
                continue
            va, vb = np.array(a["vec"].tolist()), np.array(b["vec"].tolist())
            pa_, pb = a["pid"].to_numpy(), b["pid"].to_numpy()
            s = _unit(va) @ _unit(vb).T
            linked = (s >= threshold) & (pa_[:, None] != pb[None, :])
            for i, j in zip(*np.nonzero((np.abs(s - threshold) <= DOUBT) & (pa_[:, None] != pb[None, :])), strict=True):
                linked[i, j] = cosine(va[i], vb[j]) >= threshold
            n = linked @ b["weight"].to_numpy()
            some = n > 0
            out.append(pd.DataFrame({"a": pa_[some], "b": None, "n": n[some]}).astype("Int64"))
            wants = b["wants"].to_numpy()
            if stars:
                out.append(_stars(linked, pa_, pb))
            elif wants.any():
                i, j = np.nonzero(linked & wants[None, :])
                out.append(pd.DataFrame({"a": pb[j], "b": pa_[i], "n": 0}).astype("Int64"))
        return pd.concat(out, ignore_index=True)

    return p.unionByName(q.select(p.columns)).groupBy("g", "r", "c").applyInPandas(tile, _TALLY)


def _stars(linked: np.ndarray, a: np.ndarray, b: np.ndarray) -> pd.DataFrame:
    """Components of a tile's links: each linked point with the smallest point of its component."""
    rows, cols = linked.any(1), linked.any(0)
    linked, a, b = linked[np.ix_(rows, cols)], a[rows], b[cols]
    if not len(a):
        return pd.DataFrame({"a": [], "b": [], "n": []}).astype("Int64")
    top = np.iinfo(np.int64).max
    la, lb = a.copy(), b.copy()
    while True:
        na = np.minimum(la, np.where(linked, lb[None, :], top).min(1))
        nb = np.minimum(lb, np.where(linked, na[:, None], top).min(0))
        if (na == la).all() and (nb == lb).all():
            break
        la, lb = na, nb
    e = pd.DataFrame({"a": np.r_[a, b], "b": np.r_[la, lb], "n": 0}).drop_duplicates()
    return e[e["a"] != e["b"]].astype("Int64")


def cosine(a: np.ndarray, b: np.ndarray) -> float:
    """By sums from the first component to the last, as SQL takes them."""
    dot = na = nb = 0.0
    for x, y in zip(a.tolist(), b.tolist(), strict=True):
        dot, na, nb = dot + x * y, na + x * x, nb + y * y
    return dot / (math.sqrt(na) * math.sqrt(nb))


def near_duplicates(
    df: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding", label_col: str = "label", threshold: float = 0.98,
    k: int = 8, orders: int = 16, window: int = 3, rounds: int = 4, least_change: float = 0.02, audit: int = 1000, least_recall: float = 0.999, seed: int = 11, tries: int = 3,
) -> tuple[DataFrame, dict]:
    """(result, report). result: id_col, n_links, component_id, kept; report: rounds, saturated points, list length, weights of true and found links of the audited points."""
    spark = df.sparkSession
    rows, pts = points(df, id_col, vec_col, label_col)
    n = pts.count()
    report: dict = {"points": n}
    near = spark.createDataFrame([], "a long, b long")
    by_label = pts.select(F.col("label").alias("g"), "pid", "vec", "weight", F.lit(False).alias("wants"))
    sample = cut(by_label.orderBy(F.xxhash64("pid", F.lit(seed))).limit(audit).select("g", "pid", "vec"))
    true = cut(tallied(sample, by_label, threshold).groupBy("a").agg(F.sum("n").alias("n"))) if n else None
    comps = others = None
    for attempt in range(tries if n else 0):
        length = k << attempt
        lists = cut(_nearest(first_lists(pts, orders << attempt, window, seed + attempt), length))
        for r in range(rounds):
            new = cut(_nearest(lists.select("a", "b", "sim").unionAll(local_join(lists, pts, length)), length))
            changed = new.join(lists.select("a", "b"), ["a", "b"], "left_anti").count()
            lists = new
            report["rounds"] = r + 1
            if changed <= least_change * n * length:
                break
        near = cut(near.unionAll(_both_ways(_true_links(lists, pts, threshold))).distinct())
        comps = cut(connected_components(near))
        full = lists.where((F.col("rank") == length - 1) & (F.col("sim") >= threshold - DOUBT)).select(F.col("a").alias("pid"))
        full = cut(full.join(comps, full["pid"] == comps["node"]).select("pid", F.col("root").alias("g"), F.lit(True).alias("full")))
        others, near = _weights(full, comps, near, pts, threshold)
        had = sample.join(others, "pid").select(F.col("pid").alias("a"), F.col("others").alias("have"))
        got = true.join(had, "a", "left").agg(F.sum("n"), F.sum(F.least("n", F.coalesce("have", F.lit(0))))).first()
        report |= {"list": length, "saturated": full.count(), "true": got[0] or 0, "found": got[1] or 0}
        if report["found"] >= least_recall * report["true"]:
            break
    else:
        if n:  # the last audit failed as well: nothing less than all pairs of a label is sure
            all_pairs = cut(tallied(by_label.select("g", "pid", "vec"), by_label, threshold, stars=True))
            others = cut(all_pairs.where("b IS NULL").groupBy(F.col("a").alias("pid")).agg(F.sum("n").alias("others")))
            comps = cut(connected_components(all_pairs.where("b IS NOT NULL").select("a", "b")))
            report["all_pairs"] = True
    if not n:
        return rows.select(F.col("id").alias(id_col), F.lit(0).cast("long").alias("n_links"), F.col("id").alias("component_id"), F.lit(True).alias("kept")), report
    lows = pts.join(comps, pts["pid"] == comps["node"]).groupBy("root").agg(F.min("low").alias("component"))
    comp = comps.join(lows, "root").select(F.col("node").alias("pid"), "component")
    of = pts.select("pid", "key", "weight", "low").join(comp, "pid", "left").join(others, "pid", "left")
    of = of.select("key", (F.col("weight") - 1 + F.coalesce("others", F.lit(0))).alias("n"), F.coalesce("component", "low").alias("component"))
    out = rows.join(of, "key", "left").select(
        F.col("id").alias(id_col), F.coalesce("n", F.lit(0)).cast("long").alias("n_links"), F.coalesce("component", "id").alias("component_id")
    )
    return out.withColumn("kept", F.coalesce(F.col(id_col) == F.col("component_id"), F.lit(True))), report


def _both_ways(links: DataFrame) -> DataFrame:
    return links.select("a", "b").unionAll(links.select(F.col("b").alias("a"), F.col("a").alias("b")))


def _weights(full: DataFrame, comps: DataFrame, near: DataFrame, pts: DataFrame, threshold: float) -> tuple[DataFrame, DataFrame]:
    """((pid, others): the weight of each point's links, near with what the tiles add for points that aren't saturated)."""
    if not full.isEmpty():
        crowds = full.select("g").distinct()
        inside = comps.join(crowds, comps["root"] == crowds["g"], "left_semi").select(F.col("node").alias("pid"), F.col("root").alias("g"))
        of = pts.select("pid", "vec", "weight").join(inside, "pid")
        members = cut(of.join(full.select("pid", "full"), "pid", "left").select("g", "pid", "vec", "weight", F.col("full").isNull().alias("wants")))
        tally = cut(tallied(members.where("NOT wants").select("g", "pid", "vec"), members, threshold))
        near = cut(near.unionAll(tally.where("b IS NOT NULL").select("a", "b")).distinct())
        counted = tally.where("b IS NULL").groupBy(F.col("a").alias("pid")).agg(F.sum("n").alias("others"))
    # pairs between saturated points are only counted; all others are few a point
    sparse = near.join(full.select(F.col("pid").alias("a")), "a", "left_anti").join(pts.select(F.col("pid").alias("b"), "weight"), "b")
    others = sparse.groupBy(F.col("a").alias("pid")).agg(F.sum("weight").alias("others"))
    return cut(others if full.isEmpty() else others.unionAll(counted)), near


def _true_links(lists: DataFrame, pts: DataFrame, threshold: float) -> DataFrame:
    """Links (a, b) of the lists; a cosine that is as near the threshold as rounding can move it is taken once more by one formula."""
    sure = lists.where(F.col("sim") > threshold + DOUBT).select("a", "b")
    doubt = lists.where(F.abs(F.col("sim") - threshold) <= DOUBT).select("a", "b")
    dot = "aggregate(zip_with(va, vb, (x, y) -> x * y), 0D, (s, x) -> s + x)"
    norm = "sqrt(aggregate({0}, 0D, (s, x) -> s + x * x))"
    va = pts.select(F.col("pid").alias("a"), F.col("vec").alias("va"), F.expr(norm.format("vec")).alias("na"))
    vb = pts.select(F.col("pid").alias("b"), F.col("vec").alias("vb"), F.expr(norm.format("vec")).alias("nb"))
    return sure.unionAll(doubt.join(va, "a").join(vb, "b").where(F.expr(f"{dot} / (na * nb) >= {threshold}D")).select("a", "b"))
