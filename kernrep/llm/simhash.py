"""SimHash near-duplicates (operator 2) by segment popcounts.

A fingerprint is mapped to the vector of its segments' bit counts. The Manhattan distance of two such vectors never
exceeds the Hamming distance of the fingerprints, so a range join on the integer grid with radius 2 loses no link. Two
grid points at most 2 apart share a point at most 1 from both, so each fingerprint stands in the cells at most 1 from its
own point and meets its partners by an equality join; the exact distance is checked in the join.

Segments have 4 bits first. Fingerprints of a cell that holds more than ``dense`` of them are told apart by segments of 2
bits, and where that still leaves crowded cells by segments of one bit, on whose grid the bound is the Hamming distance itself
and a cell holds at most 65 fingerprints. There each cell links its fingerprints to the smallest one, which keeps
components whole in linear space. Two partners that share a crowded cell both go on, so no link is lost on the way.

Only distinct fingerprints are joined; copies come in at the end. Null or empty texts have fingerprint zero and link like
any other. Rows with a null id keep their row; they take part in links but never give a component its id. Rows that repeat
are rows of their own. Very long texts: memory in proportion to the text. Columns of df other than the two named are not
read, so none can clash. Empty table: no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import connected_components, cut, small_batches, worker_begins

#: Bits of a segment, from the coarsest grid to the finest.
SEGMENT_BITS = (4, 2, 1)
RADIUS = 2


def fingerprint(text: bytes, width: int) -> int:
    """64-bit SimHash of the word shingles, repeats included, with A-Z lower-cased; words end at ASCII white space."""
    words = text.lower().split()
    if not words:
        return 0
    joined = b" ".join(words)
    if len(words) < width:
        hashes = np.array([xxhash.xxh64_intdigest(joined, 42)], dtype=np.uint64)
        return _majority([hashes])
    ends = np.cumsum(np.fromiter(map(len, words), dtype=np.int64, count=len(words)) + 1) - 1
    starts = np.r_[0, ends[:-1] + 1]
    digest = xxhash.xxh64_intdigest
    spans = list(zip(starts[: len(words) - width + 1].tolist(), ends[width - 1 :].tolist(), strict=True))
    step = 1 << 16
    return _majority([np.fromiter((digest(joined[a:b], 42) for a, b in spans[i : i + step]), dtype=np.uint64) for i in range(0, len(spans), step)])


def _majority(parts: list[np.ndarray]) -> int:
    total, n = np.zeros(64, dtype=np.int64), 0
    for h in parts:
        bits = np.unpackbits(h.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        for i in range(0, len(bits), 255):
            total += np.add.reduce(bits[i : i + 255], axis=0, dtype=np.uint8)
        n += len(h)
    return int(np.packbits(2 * total > n, bitorder="little").view("<u8")[0])


def fingerprints(df: DataFrame, id_col: str, text_col: str, width: int) -> DataFrame:
    """(id, row, fp): row is xxhash64 of the text, fp the fingerprint as a signed long."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker_begins("simhash")
        for b in batches:
            fp = np.fromiter((fingerprint(t or b"", width) for t in b.column(2).cast(pa.binary()).to_pylist()), dtype=np.uint64, count=len(b))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(fp.view(np.int64))], names=["id", "row", "fp"])

    small_batches(df.sparkSession)
    text = F.col(text_col).cast("string")
    return df.select(F.col(id_col).cast("long").alias("id"), F.xxhash64(text).alias("row"), text.alias("text")).mapInArrow(run, "id long, row long, fp long")


def _cells(fps: DataFrame, bits: int) -> DataFrame:
    """(fp, cell): the grid points at most one from a fingerprint's counts in segments of so many bits, each as one number."""
    if bits == 1:  # the grid's points are the words themselves
        near = [F.col("fp").bitwiseXOR(F.lit(1 << i if i < 63 else -(1 << 63)).cast("long")) for i in range(64)]
        return fps.select("fp", F.explode(F.array(F.col("fp"), *near)).alias("cell"))
    n, unit = 64 // bits, [(bits + 1) ** s for s in range(64 // bits)]
    counts = [F.bit_count(F.shiftrightunsigned("fp", bits * s).bitwiseAND(F.lit((1 << bits) - 1))).cast("long").alias(f"c{s}") for s in range(n)]
    c = [F.col(f"c{s}") for s in range(n)]
    own = fps.select("fp", *counts).withColumn("own", sum((c[s] * unit[s] for s in range(1, n)), c[0]))
    steps = [F.when(c[s] > 0, F.col("own") - unit[s]) for s in range(n)] + [F.when(c[s] < bits, F.col("own") + unit[s]) for s in range(n)]
    return own.select("fp", F.explode(F.array(F.col("own"), *steps)).alias("cell")).where("cell IS NOT NULL")


def links(fps: DataFrame, dense: int = 48) -> DataFrame:
    """Edges (a, b) between distinct fingerprints ``fps(fp)`` whose components are those of all pairs at most 2 bits apart."""
    out, left = None, fps.select("fp")
    for bits in SEGMENT_BITS:
        cells = _cells(left, bits)
        if bits == 1:
            around = cells.groupBy("cell").agg(F.collect_set("fp").alias("fps")).where(F.size("fps") > 1)  # at most 65
            new = around.select(F.array_min("fps").alias("a"), F.explode("fps").alias("b")).where("a <> b")
        else:
            met = cells.groupBy("cell").agg(F.count("*").alias("n")).where("n > 1")
            live = cut(cells.join(met, "cell"))
            few = live.where(F.col("n") <= dense)
            a, b = few.select("cell", F.col("fp").alias("a")), few.select("cell", F.col("fp").alias("b"))
            new = a.join(b, (a["cell"] == b["cell"]) & (F.col("a") < F.col("b")) & (F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) <= RADIUS)).select("a", "b")
            left = cut(live.where(F.col("n") > dense).select("fp").distinct())
        out = new if out is None else out.unionAll(new)
        if left.isEmpty():
            break
    return out.distinct()


def components(df: DataFrame, id_col: str, text_col: str, width: int, dense: int) -> DataFrame:
    """(id, row, fp, root, component_id): root is the component's smallest fingerprint, which no other component has."""
    of = cut(fingerprints(df, id_col, text_col, width))
    distinct = cut(of.groupBy("fp").agg(F.min("id").alias("low")))
    comps = connected_components(links(distinct.select("fp"), dense))
    joined = distinct.join(comps, distinct["fp"] == comps["node"], "left").select("fp", "low", F.coalesce("root", "fp").alias("root"))
    lowest = joined.groupBy("root").agg(F.min("low").alias("component_id"))
    return of.join(joined.join(lowest, "root").select("fp", "root", "component_id"), "fp")


def near_duplicates(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 5, dense: int = 48) -> DataFrame:
    """One row per row of df: id_col, fp (signed), component_id (smallest id reachable over links of at most 2 bits)."""
    return components(df, id_col, text_col, width, dense).select(F.col("id").alias(id_col), "fp", "component_id")


def one_of_each(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 5, dense: int = 48) -> DataFrame:
    """Of each component the row of smallest (id, row hash), with df's columns; null ids come last, so each component keeps one row.

    Components that share an id are told apart by their fingerprints. Of rows that repeat in id and text any one stays.
    """
    found = components(df, id_col, text_col, width, dense)
    first = found.groupBy("root").agg(F.min(F.struct(F.col("id").isNull().alias("no_id"), "id", "row")).alias("k"))
    first = first.select(F.col("k.id").alias("__id"), F.col("k.row").alias("__row"))
    keyed = df.withColumns({"__simhash_id": F.col(id_col).cast("long"), "__simhash_row": F.xxhash64(F.col(text_col).cast("string"))})
    kept = keyed.join(first, keyed["__simhash_id"].eqNullSafe(first["__id"]) & (keyed["__simhash_row"] == first["__row"]), "left_semi")
    return kept.dropDuplicates(["__simhash_id", "__simhash_row"]).select([F.col(f"`{c}`") for c in df.columns])
