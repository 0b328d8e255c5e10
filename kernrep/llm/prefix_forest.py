"""Approximate nearest neighbours by a forest of hash prefixes (operator 3).

Every tree gives a row a long string of symbols and keeps the strings in one sorted array, which Spark's range partitions
hold: a symbol tells to which of the 2m directions of a random rotation the row lies nearest (cross-polytope hashing), so
rows of a common prefix lie near each other. Inner products become angles by one more component that fills every
row up to the largest length; a query has zero there.

A query descends to its place in each tree's array. The rows around that place, ``window`` in number, are those of the longest common
prefixes, of whatever length these are. Then all trees ascend together, one symbol at a time, until the rows that they have
at that prefix length or a longer one are ``wanted`` distinct ones; these are scored by the exact inner product in double
precision. So a query looks at a number of rows that doesn't grow with the table, in blocks of rows that requests visit; a dense cluster
only makes the prefixes longer.

Recall is measured in every run: a bounded number of queries is compared with all rows, and while it is too low more trees are
planted, twice as many each time, whose finds join the earlier ones. An error, not a poor result, follows if the last of
``tries`` plantings is still below ``least_recall``.

All rows are indexed, none sampled. Rows of equal vectors are one point of the index with the k + 1 smallest of their
(id, row), which is all that a result can need of them. Null, zero and non-finite vectors take no part, nor do rows of another length than the query's. A query
never finds its own row; other rows of the same id are found. Repeated rows are rows of their own. Ties in score go to the
smaller id. Very long vectors: memory of blocks of rows grows with their length. Only the named columns are read, so no
other column can clash. Empty table: no rows.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from .common import cut, release

#: Most directions of a rotation, rows of a scoring block, and rows of a sorted array that are looked at together.
MOST_AXES, BLOCK_ROWS, RUN_ROWS = 64, 8192, 1 << 18


def axes(length: int) -> int:
    """Axes of the rotations for vectors of this length with the component added: a power of two."""
    return min(MOST_AXES, 1 << int(math.log2(length + 1)))


@lru_cache(maxsize=2048)
def rotation(seed: int, tree: int, symbol: int, length: int) -> np.ndarray:
    rng = np.random.default_rng([seed, tree, symbol, length])
    return np.linalg.qr(rng.standard_normal((length + 1, axes(length))))[0].astype(np.float32)


def words(x: np.ndarray, seed: int, tree: int, symbols: int) -> np.ndarray:
    """The strings of one tree as numbers, first symbol highest. x: rows with the component added."""
    length = x.shape[1] - 1
    bits, out = int(math.log2(2 * axes(length))), np.zeros(len(x), dtype=np.int64)
    for s in range(symbols):
        y = x @ rotation(seed, tree, s, length)
        at = np.abs(y).argmax(1)
        out = out << bits | 2 * at + (y[np.arange(len(x)), at] > 0)
    return out


def string_length(rows: int, length: int) -> int:
    """Symbols of a string: enough to tell that many rows apart, and two more for clusters."""
    bits = int(math.log2(2 * axes(length)))
    return max(1, min(62 // bits, 2 + math.ceil(math.log2(max(2, rows)) / bits)))


def planted(points: DataFrame, rows: int, longest: float, trees: range, seed: int) -> DataFrame:
    """(length, tree, word, pid, asks): an entry per point and tree, and one more for each query point. points: (pid, vec, asks)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            pid, asks, sizes = b.column(0).to_numpy(), b.column(2).to_numpy(zero_copy_only=False), b.column(1).value_lengths().to_numpy()
            for n in np.unique(sizes):
                at = np.flatnonzero(sizes == n)
                x = _matrix(b.column(1).take(pa.array(at)))
                size = np.linalg.norm(x, axis=1, keepdims=True)
                own = np.hstack([x / longest, np.sqrt(np.maximum(0, 1 - (size / longest) ** 2))]).astype(np.float32)
                q = at[asks[at]]
                query = np.hstack([x[asks[at]] / size[asks[at]], np.zeros((len(q), 1))]).astype(np.float32)
                entries, m = np.vstack([own, query]), len(at) + len(q)
                is_query = pa.array(np.arange(m) >= len(at))
                ids = pa.array(np.r_[pid[at], pid[q]])
                for t in trees:
                    word = words(entries, seed, t, string_length(rows, int(n)))
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(m, n, np.int32)), pa.array(np.full(m, t, np.int32)), pa.array(word), ids, is_query], names=["length", "tree", "word", "pid", "asks"])

    return points.select("pid", "vec", "asks").mapInArrow(run, "length int, tree int, word long, pid long, asks boolean")


def _matrix(column: pa.Array) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).reshape(len(column), -1) if len(column) else np.zeros((0, 0))


def around(entries: DataFrame, rows: int, window: int) -> DataFrame:
    """(q, kind, pids, prefix): of each query entry the ``window`` entries about its place, with the symbols that they share with it."""
    half = max(1, window // 2)

    def look(f: dict[str, np.ndarray], begin: int, end: int) -> pa.RecordBatch:
        """For the query entries at places begin to end."""
        rows_at = np.flatnonzero(~f["asks"])
        at = begin + np.flatnonzero(f["asks"][begin:end])
        place = np.searchsorted(rows_at, at)[:, None] + np.arange(-half, half)
        ok = (place >= 0) & (place < len(rows_at))
        found = rows_at[np.clip(place, 0, max(0, len(rows_at) - 1))] if len(rows_at) else np.zeros_like(place)
        ok &= (f["length"][found] == f["length"][at][:, None]) & (f["tree"][found] == f["tree"][at][:, None])
        bits = np.array([int(math.log2(2 * axes(int(n)))) for n in f["length"][at]], dtype=np.int64)[:, None]
        symbols = np.array([string_length(rows, int(n)) for n in f["length"][at]], dtype=np.int64)[:, None]
        differ = np.frexp((f["word"][found] ^ f["word"][at][:, None]).astype(np.float64))[1]  # bits from the first that differs
        same = symbols - -(-differ // np.maximum(1, bits))
        ends = pa.array(np.r_[0, np.cumsum(ok.sum(1))].astype(np.int32))
        pids = pa.ListArray.from_arrays(ends, pa.array(f["pid"][found][ok]))
        prefix = pa.ListArray.from_arrays(ends, pa.array(same[ok].astype(np.int8)))
        return pa.RecordBatch.from_arrays([pa.array(f["pid"][at]), pa.array(np.ones(len(at), np.int32)), pa.nulls(len(at), pa.list_(pa.float64())), pids, prefix], names=["q", "kind", "vec", "pids", "prefix"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, np.ndarray] | None = None
        fresh: list[pa.RecordBatch] = []
        begin = n = 0

        def joined() -> dict[str, np.ndarray]:
            cols = {c: np.concatenate([b.column(c).to_numpy(zero_copy_only=False) for b in fresh]) for c in ("length", "tree", "word", "pid", "asks")}
            return cols if held is None else {c: np.concatenate([held[c], cols[c]]) for c in cols}

        for b in batches:
            fresh.append(b)
            n += len(b)
            if n >= RUN_ROWS:
                f = joined()
                rows_at = np.flatnonzero(~f["asks"])
                if len(rows_at) > 2 * half:
                    end = int(rows_at[-half])  # after it stand as many rows as a window takes
                    if end > begin:
                        yield look(f, begin, end)
                        first = int(rows_at[max(0, int(np.searchsorted(rows_at, end)) - half)])
                        held, begin = {c: v[first:] for c, v in f.items()}, end - first
                    else:
                        held = f
                else:
                    held = f
                fresh, n = [], 0
        if fresh or held is not None:
            f = joined() if fresh else held
            yield look(f, begin, len(f["pid"]))

    order = ("length", "tree", "word", "pid")
    return entries.repartitionByRange(*order).sortWithinPartitions(*order).mapInArrow(run, "q long, kind int, vec array<double>, pids array<long>, prefix array<tinyint>")


def block_of(pid, blocks: int):
    """The scoring block of a point; a column or numbers."""
    if isinstance(pid, str):
        return F.expr(f"cast((shiftright({pid}, 33) * 31 + {pid}) % {blocks} as int)")
    return ((pid >> 33) * 31 + pid) % blocks


_REQUEST = "block int, kind int, pid long, low long, vec array<double>, pids array<long>"


def ascended(lists: DataFrame, wanted: int, blocks: int) -> DataFrame:
    """Requests (block, kind 1, pid of the query, vec, pids): each query's rows of longest prefixes over all trees, by block.

    lists: rows of around() and one with kind 0 and the vector for each query.
    """

    def one(q: int, vec, pids: list[np.ndarray], prefix: list[np.ndarray]) -> pa.RecordBatch | None:
        if not pids:
            return None
        p, same = np.concatenate(pids), np.concatenate(prefix)
        order = np.lexsort((-same, p))
        first = order[np.r_[True, p[order][1:] != p[order][:-1]]] if len(order) else order
        p, same = p[first], same[first]
        depth = int(same.max(initial=0))
        while depth > 0 and np.count_nonzero(same >= depth) < wanted:
            depth -= 1
        p = p[same >= depth]
        at = block_of(p, blocks)
        p = p[np.lexsort((p, at))]
        known, starts = np.unique(np.sort(at), return_index=True)
        if not len(known):
            return None
        m = len(known)
        return pa.RecordBatch.from_arrays([pa.array(known.astype(np.int32)), pa.array(np.ones(m, np.int32)), pa.array(np.full(m, q)), pa.nulls(m, pa.int64()), pa.array([vec] * m, pa.list_(pa.float64())), pa.ListArray.from_arrays(pa.array(np.r_[starts, len(p)].astype(np.int32)), pa.array(p))], names=["block", "kind", "pid", "low", "vec", "pids"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        q = vec = None
        pids: list[np.ndarray] = []
        prefix: list[np.ndarray] = []
        for b in batches:
            ids, kinds = b.column(0).to_numpy(), b.column(1).to_numpy()
            for i in range(len(b)):
                if kinds[i] == 0:
                    if q is not None and (out := one(q, vec, pids, prefix)) is not None:
                        yield out
                    q, vec, pids, prefix = int(ids[i]), b.column(2)[i].values.to_numpy(), [], []
                else:
                    pids.append(b.column(3)[i].values.to_numpy())
                    prefix.append(b.column(4)[i].values.to_numpy())
        if q is not None and (out := one(q, vec, pids, prefix)) is not None:
            yield out

    return lists.repartition("q").sortWithinPartitions("q", "kind").mapInArrow(run, _REQUEST)


_SCORED = "q long, pid long, low long, score double"


def _top(x: np.ndarray, pid: np.ndarray, low: np.ndarray, q: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """(places, scores) of the k best rows for q; those that count are scored once more, one by one, so that a score doesn't depend on its block."""
    score = x @ q
    at = np.arange(len(x))
    if len(at) > k:
        floor = np.partition(score, -k)[-k]
        at = np.flatnonzero(score >= floor - 1e-12 * (1 + abs(floor)))
    score = np.array([float(np.dot(x[j], q)) for j in at])
    best = np.lexsort((pid[at], low[at], -score))[:k]
    return at[best], score[best]


def scored(requests: DataFrame, points: DataFrame, blocks: int, k: int) -> DataFrame:
    """(q, pid, low, score): the k best of each request. A task holds one block of points and lets its requests pass."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, parts, known = None, [], {}
        for b in batches:
            block, kind = b.column(0).to_numpy(), b.column(1).to_numpy()
            out: list[tuple] = []
            for i in range(len(b)):
                if block[i] != now:
                    now, parts, known = block[i], [], {}
                if kind[i] == 0:
                    parts.append((b.column(2)[i].as_py(), b.column(3)[i].as_py(), b.column(4)[i].values.to_numpy()))
                    continue
                if parts:
                    for n in {len(p[2]) for p in parts}:
                        some = sorted((p for p in parts if len(p[2]) == n), key=lambda p: p[0])
                        known[n] = (np.array([p[0] for p in some]), np.array([p[1] for p in some]), np.array([p[2] for p in some]))
                    parts = []
                q = b.column(4)[i].values.to_numpy()
                pid, low, x = known[len(q)]
                at = np.searchsorted(pid, b.column(5)[i].values.to_numpy())
                best, score = _top(x[at], pid[at], low[at], q, k)
                out.append((np.full(len(best), b.column(2)[i].as_py()), pid[at][best], low[at][best], score))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in zip(*out, strict=True)], names=["q", "pid", "low", "score"])

    of = points.select(block_of("pid", blocks).alias("block"), F.lit(0).alias("kind"), "pid", F.col("ids")[0]["id"].alias("low"), "vec", F.lit(None).cast("array<long>").alias("pids"))
    return of.unionByName(requests).repartition("block").sortWithinPartitions("block", "kind").mapInArrow(run, _SCORED)


def by_force(queries: list[tuple[int, np.ndarray]], points: DataFrame, k: int) -> DataFrame:
    """(q, pid): the k best points of each of a bounded number of queries, over all points."""
    given = points.sparkSession.sparkContext.broadcast(queries)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best = {q: (np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)) for q, _ in given.value}
        for b in batches:
            sizes = b.column(2).value_lengths().to_numpy()
            for n in np.unique(sizes):
                at = np.flatnonzero(sizes == n)
                x, pid, low = _matrix(b.column(2).take(pa.array(at))), b.column(0).to_numpy()[at], b.column(1).to_numpy(zero_copy_only=False)[at]
                for q, v in given.value:
                    if len(v) == n:
                        top, score = _top(x, pid, low, v, k)
                        p, w, s = (np.concatenate(c) for c in zip(best[q], (pid[top], low[top], score), strict=True))
                        keep = np.lexsort((p, w, -s))[:k]
                        best[q] = p[keep], w[keep], s[keep]
        for q, (p, w, s) in best.items():
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(p), q)), pa.array(p), pa.array(w), pa.array(s)], names=["q", "pid", "low", "score"])

    every = points.select("pid", F.col("ids")[0]["id"].alias("low"), "vec").mapInArrow(run, _SCORED)
    return _best(every, k).select("q", "pid")


def _best(found: DataFrame, k: int) -> DataFrame:
    order = W.partitionBy("q").orderBy(F.desc("score"), F.col("low").asc_nulls_last(), "pid")
    return found.withColumn("nth", F.row_number().over(order)).where(F.col("nth") <= k).drop("nth")


def usable(v: Column) -> Column:
    fine = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return F.coalesce(fine & F.exists(v, lambda x: x != 0), F.lit(False))


def index(rows: DataFrame, k: int) -> DataFrame:
    """(pid, vec, asks, ids): points of distinct vectors with the k + 1 smallest (id, row). rows: (id, row, vec, asks, h)."""
    nth = F.row_number().over(W.partitionBy("h", "vec").orderBy(F.col("id").asc_nulls_last(), "row"))  # limited before it is dealt out
    first = rows.select("h", "vec", "id", "row").withColumn("nth", nth).where(F.col("nth") <= k + 1)
    ids = first.groupBy("h", "vec").agg(F.transform(F.sort_array(F.collect_list(F.struct("nth", "id", "row"))), lambda s: F.struct(s["id"].alias("id"), s["row"].alias("row"))).alias("ids"))
    asks = rows.groupBy("h", "vec").agg(F.max("asks").alias("asks"))
    return asks.join(ids, ["h", "vec"]).withColumn("pid", F.monotonically_increasing_id())


def search(
    df: DataFrame, asks: Column, k: int = 20, id_col: str = "vec_id", vec_col: str = "embedding", trees: int = 128, window: int = 64,
    wanted: int = 1 << 20, audit: int = 100, least_recall: float = 0.92, tries: int = 5, seed: int = 3,
) -> tuple[DataFrame, dict]:
    """((query_id, rank, vec_id, score) for every row of df for which ``asks`` holds, report). report: trees, recall, points, looked_at (distinct rows a query, on average).

    wanted: distinct rows at which the ascent ends; by default it goes up to the last symbol that the windows still share.
    """
    spark = df.sparkSession
    vec = F.transform(F.col(vec_col), lambda x: x.cast("double"))
    rows = df.select(F.col(id_col).cast("long").alias("id"), vec.alias("vec"), F.coalesce(asks, F.lit(False)).alias("asks")).where(usable(F.col("vec")))
    rows = cut(rows.withColumns({"row": F.monotonically_increasing_id(), "h": F.xxhash64("vec")}))
    points = cut(index(rows, k))
    square = F.aggregate("vec", F.lit(0.0), lambda s, v: s + v * v)
    n, longest = points.agg(F.count("*"), F.max(F.sqrt(square))).first()
    report: dict = {"points": n, "trees": 0, "recall": None}
    best = spark.createDataFrame([], _SCORED)
    if n:
        blocks = max(1, -(-n // BLOCK_ROWS))
        asked = points.where("asks").select(F.col("pid").alias("q"), F.lit(0).alias("kind"), "vec", F.lit(None).cast("array<long>").alias("pids"), F.lit(None).cast("array<tinyint>").alias("prefix"))
        sample = [(r["q"], np.array(r["vec"])) for r in asked.orderBy(F.xxhash64("q")).select("q", "vec").limit(audit).collect()]
        true = cut(by_force(sample, points, k + 1).where("q <> pid"))
        truths = true.count()
        for attempt in range(tries if sample else 0):
            more = range(report["trees"], report["trees"] + (trees << max(0, attempt - 1)))
            entries = cut(planted(points, n, float(longest), more, seed))
            requests = cut(ascended(asked.unionByName(around(entries, n, window)), wanted, blocks))
            best = cut(_best(best.unionByName(scored(requests, points, blocks, k + 1)).dropDuplicates(["q", "pid"]), k + 1))
            release(spark)
            found = true.join(best, ["q", "pid"], "left_semi").count()
            looked = requests.agg(F.sum(F.size("pids"))).first()[0] or 0
            report |= {"trees": more.stop, "recall": found / truths if truths else 1.0, "looked_at": report.get("looked_at", 0) + looked / max(1, asked.count())}
            if report["recall"] >= least_recall:
                break
        else:
            if sample:
                raise RuntimeError(f"recall {report['recall']:.3f} after {report['trees']} trees; more trees or a wider window are needed")
    near = best.join(points.select("pid", "ids"), "pid").select("q", "score", F.explode("ids").alias("r"))
    order = F.struct((-F.col("score")).alias("far"), F.col("r.id").isNull().alias("no_id"), F.col("r.id").alias("id"), F.col("r.row").alias("row"))
    top = near.groupBy("q").agg(F.slice(F.sort_array(F.collect_list(order)), 1, k + 1).alias("top"))  # of at most (k + 1) ** 2
    who = rows.where("asks").join(points.where("asks").select("h", "vec", "pid"), ["h", "vec"]).select(F.col("id").alias("query_id"), F.col("row").alias("own"), F.col("pid").alias("q"))
    others = F.slice(F.filter("top", lambda s: s["row"] != F.col("own")), 1, k)
    out = who.join(top, "q").select("query_id", F.posexplode(others).alias("nth", "s"))
    return out.select("query_id", (F.col("nth") + 1).alias("rank"), F.col("s.id").alias("vec_id"), (-F.col("s.far")).alias("score")), report


def nearest(df: DataFrame, asks: Column, k: int = 20, **more) -> DataFrame:
    """(query_id, rank, vec_id, score) for every row of df for which ``asks`` holds."""
    return search(df, asks, k, **more)[0]
