"""Sharding by extendible hashing (operator 8), with DataFrame functions only.

A row's key is hashed to 60 bits (from md5, which SQL engines share). The directory begins with one bucket for all rows;
a bucket over the byte limit splits on its next bit, others stay. Bucket sizes at every depth of a stretch of ``STRIDE`` bits
come from one histogram of the stretch's prefixes, and only rows of buckets that are still too large go to the next
stretch. So a pass aggregates at most 2**STRIDE rows a task before its shuffle and there are at most 60 / STRIDE passes.

Rows whose hashes are all equal (a hot key) can't be split by bits. Their bucket of full depth is cut into pages. Its rows are
dealt to as many groups as its bytes and rows need, by a hash; each group is paged by running bytes in the order of the
row hash, so a hot key is no single task and has about as many pages as its bytes fill. A row over half of the limit is a page of its own, and
one over the limit is the only thing that exceeds it. Null keys hash as the text ``null``; null texts weigh 0
bytes; an empty table has no shards. Rows that repeat are rows of their own. Very long texts: only their lengths are kept.
Only the named columns are read, under names of their own, so that no other column can clash.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from .common import cut

BITS, STRIDE = 60, 12


def key_hash(key: Column) -> Column:
    """60 bits of the key's md5 as a long."""
    return F.conv(F.substring(F.md5(F.coalesce(key.cast("string"), F.lit("null"))), 1, BITS // 4), 16, 10).cast("long")


def prefix(h: Column, depth: Column | int) -> Column:
    """The first so many bits of a hash, as a number."""
    depth = F.lit(depth) if isinstance(depth, int) else depth
    return F.call_function("shiftright", h, (F.lit(BITS) - depth).cast("int"))


def shards(df: DataFrame, limit: int, id_col: str = "doc_id", size: Column | None = None, row: Column | None = None) -> DataFrame:
    """One row per row of df: __id, __row, bytes, depth, prefix (the bucket's bits as text), page (0 unless overflowing), shard.

    limit: most bytes of a shard. size: a row's bytes (UTF-8 length of text by default).
    """
    rest = cut(
        df.select(
            F.col(id_col).alias("__id"),
            (F.xxhash64("text") if row is None else row).alias("__row"),
            key_hash(F.col(id_col)).alias("__h"),
            F.coalesce(F.octet_length("text") if size is None else size, F.lit(0)).cast("long").alias("bytes"),
        )
    )
    done = []
    for start in range(0, BITS, STRIDE):
        end = start + STRIDE
        p = prefix(F.col("__h"), end)
        sizes = rest.groupBy(p.alias("p")).agg(F.sum("bytes").alias("bytes"))
        directory = cut(_histogram_depths(sizes, start, limit))
        placed = rest.withColumn("__p", p).join(directory, F.col("__p") == F.col("p"))
        done.append(placed.where("depth IS NOT NULL").select("__id", "__row", "__h", "bytes", "depth", F.lit(0).cast("long").alias("page")))
        if directory.where("depth IS NULL").isEmpty():
            break
        rest = placed.where("depth IS NULL").select("__id", "__row", "__h", "bytes")
        if end < BITS:
            rest = cut(rest)
    else:
        done.append(_pages(rest, limit))
    out = done[0]
    for x in done[1:]:
        out = out.unionByName(x)
    bits = F.lpad(F.bin(prefix(F.col("__h"), F.col("depth"))), F.col("depth"), F.lit("0"))
    out = out.withColumn("prefix", F.when(F.col("depth") == 0, F.lit("")).otherwise(bits))
    return out.select("__id", "__row", "bytes", "depth", "prefix", "page", F.concat_ws("-", F.lit("s"), "prefix", F.when(F.col("page") > 0, F.col("page").cast("string"))).alias("shard"))


def _histogram_depths(sizes: DataFrame, start: int, limit: int) -> DataFrame:
    """(p, depth) from (p, bytes) of a stretch's last depth: the least depth whose bucket fits, null where none does."""
    end = start + STRIDE
    at = F.explode(F.sequence(F.lit(start), F.lit(end))).alias("d")
    every = sizes.select("p", "bytes", at).withColumn("q", F.call_function("shiftright", "p", F.lit(end) - F.col("d")))
    buckets = every.groupBy("d", "q").agg(F.sum("bytes").alias("total"), F.collect_list("p").alias("ps"))  # at most 2**STRIDE
    return buckets.select(F.explode("ps").alias("p"), F.when(F.col("total") <= limit, F.col("d")).alias("d")).groupBy("p").agg(F.min("d").alias("depth"))


#: A group of a hot key's rows has about so many pages and at most about so many rows; sizes of at most so many hot keys are broadcast.
GROUP_PAGES, GROUP_ROWS, BROADCAST_ROWS = 64, 1_000_000, 100_000


def _pages(rows: DataFrame, limit: int) -> DataFrame:
    """Overflow pages of buckets that no bit splits.

    A page takes the rows that begin within the same stretch of running bytes; the stretch is the limit less the largest of
    the rows that don't fill half a limit alone, so that the last row of a page still fits.
    """
    small = F.col("bytes") <= max(1, limit // 2)
    hot = rows.groupBy("__h").agg(
        F.ceil(F.greatest(F.sum("bytes") / (GROUP_PAGES * limit), F.count("*") / GROUP_ROWS, F.lit(1))).alias("__groups"),
        (limit - F.coalesce(F.max(F.when(small, F.col("bytes"))), F.lit(0))).alias("__stretch"),
    )
    hot = cut(hot)
    hot = F.broadcast(hot) if hot.count() <= BROADCAST_ROWS else hot
    g = F.pmod(F.xxhash64("__row", F.monotonically_increasing_id()), F.col("__groups"))
    r = cut(rows.join(hot, "__h").withColumn("__g", g))
    inside = W.partitionBy("__h", "__g").orderBy("__row", "bytes")
    before = F.sum(F.when(small, F.col("bytes")).otherwise(0)).over(inside.rowsBetween(W.unboundedPreceding, -1))
    place = F.when(small, F.floor(F.coalesce(before, F.lit(0)) / F.greatest(F.lit(1), F.col("__stretch")))).otherwise(-F.row_number().over(inside))
    p = r.withColumn("__place", place)
    p = p.withColumn("__nth", F.dense_rank().over(W.partitionBy("__h", "__g").orderBy("__place")).cast("long"))
    per_group = p.groupBy("__h", "__g").agg(F.max("__nth").alias("__pages"))
    first = F.coalesce(F.sum("__pages").over(W.partitionBy("__h").orderBy("__g").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    starts = per_group.select("__h", "__g", first.alias("__first"))
    return p.join(starts, ["__h", "__g"]).select("__id", "__row", "__h", "bytes", F.lit(BITS).alias("depth"), (F.col("__first") + F.col("__nth")).alias("page"))
