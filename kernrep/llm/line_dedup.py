"""Line-level near-duplicate removal (operator 6): an exact set-similarity join of line token sets.

A line is the text between line feeds, its tokens are its distinct words between ASCII white space. Lines are ordered by
(id, row hash, line number). A line goes if an earlier line of the corpus has Jaccard similarity >= threshold to it,
whether or not that earlier line stays. Lines without tokens always stay.

1. Word counts of all documents go to a count sketch of fixed size, summed block by block.
2. Tokens of a line are ordered by (sketch count, hash), rare ones first. Any order is right; a rarer one is only faster.
   Words that occur once can't be shared and are left out of the index.
3. Equal sets meet by a 64-bit signature and are represented by their first line. A second signature from other hash bits
   tells different sets apart that share the first; these get new signatures before anything else is done, so sets count
   as equal only if 128 bits agree. A set that has an earlier similar set is decided: all its lines go. Of other sets
   all lines but the first go.
4. Groups of many variants are thinned first: each set is compared with the earliest set that shares one of its two
   min-hash keys, which decides most members of a group in linear time.
5. Each set stands under its prefix tokens and size class; the join keeps pairs of which one set is still undecided and that
   pass the length filter, the positional filter, and a bound on the symmetric difference by parity bitmaps, all of
   which are necessary conditions. So the result is exact whatever step 4 has found.
6. Sets in such pairs are read again (lines are skipped by a Bloom filter, exactness doesn't depend on it) and
   their Jaccard similarity is counted from token hashes of 64 bits (xxHash), which are only ever compared within a pair.

Exact means: but for agreeing hashes, 128 bits over all lines and 64 bits within a pair. No step gathers a group: a batch of
texts sends a hot line once, the last join broadcasts the few sets that have most lines and deals out the others.
Null text: no lines, stays null. Null ids come after all others. Rows that repeat in id and text are one document: they
are treated alike. Empty table: no rows. Very long lines and texts: time and memory in proportion to the text. Other columns of
df aren't touched, whatever their names.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterator
from fractions import Fraction

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StringType

from .common import cut, release, small_batches, stored, worker_begins

SKETCH_BITS, BLOCK_BITS = 24, 16
#: Size class k holds sets of 2**k to 2**(k + 1) - 1 tokens.
BANDS = 2
#: The index is joined in so many rounds; flags of at most so many sets are broadcast, more are joined by a shuffle.
ROUNDS, BROADCAST_ROWS = 2, 1_000_000
#: At most so many sets, those with most lines, are broadcast in the last join.
HOT_MOST = 50_000


_P1, _P2, _LOW = np.uint64(0x9E3779B185EBCA87), np.uint64(0xC2B2AE3D27D4EB4F), np.uint64(0xFFFFFFFF)
#: What XXH3 puts into words of 4 to 8 bytes, and into the lower and upper parts of those of 9 to 16.
_FLIP_8, _FLIP_LOW, _FLIP_HIGH = (np.uint64(x) for x in (0xC4F023344DC994AC, 0x59973F0033362349, 0xC202797692D63D58))


def _product(x: np.ndarray, k: np.uint64) -> tuple[np.ndarray, np.ndarray]:
    """Lower and upper 64 bits of x * k."""
    x0, x1, k0, k1 = x & _LOW, x >> np.uint64(32), k & _LOW, k >> np.uint64(32)
    mid = x1 * k0
    cross = (x0 * k0 >> np.uint64(32)) + (mid & _LOW) + x0 * k1
    return x * k, (mid >> np.uint64(32)) + (cross >> np.uint64(32)) + x1 * k1


def _avalanche(x: np.ndarray) -> np.ndarray:
    x = (x ^ x >> np.uint64(37)) * np.uint64(0x165667919E3779F9)
    return x ^ x >> np.uint64(32)


def _xxh3(words: pa.Array) -> np.ndarray:
    """XXH3 of 128 bits, seed zero, as the library gives it: a row of two numbers a word. Words of 4 to 16 bytes, which most are, go by arrays."""
    words = words.cast(pa.large_binary())
    out = np.empty((len(words), 2), dtype=np.uint64)
    sizes = pc.binary_length(words).to_numpy()
    long = np.minimum(sizes, 17).astype(np.uint8)
    by_size = np.argsort(long, kind="stable")
    ends = np.cumsum(np.bincount(long, minlength=18))
    others = np.r_[by_size[: ends[3]], by_size[ends[16] :]]
    if len(others):
        known = words.take(pa.array(others)).to_numpy(zero_copy_only=False)
        out[others] = np.frombuffer(b"".join(map(xxhash.xxh3_128_digest, known)), ">u8").reshape(-1, 2)[:, ::-1]
    if len(others) == len(words):
        return out
    starts = np.frombuffer(words.buffers()[1], np.int64)[words.offset : words.offset + len(words)]
    data = np.frombuffer(words.buffers()[2], np.uint8)
    if len(data) < 8:
        data = np.r_[data, np.zeros(8, np.uint8)]
    lanes = {k: np.lib.stride_tricks.sliding_window_view(data, k) for k in (4, 8)}

    def lane(at: np.ndarray, k: int) -> np.ndarray:
        return lanes[k][at].view(f"<u{k}").reshape(-1).astype(np.uint64)

    with np.errstate(over="ignore"):
        for n in range(4, 17):
            these = by_size[ends[n - 1] : ends[n]]
            at = starts[these]
            if n <= 8:
                low, high = _product((lane(at, 4) | lane(at + n - 4, 4) << np.uint64(32)) ^ _FLIP_8, _P1 + np.uint64(4 * n))
                high += low << np.uint64(1)
                low ^= high >> np.uint64(3)
                low = (low ^ low >> np.uint64(35)) * np.uint64(0x9FB21C651E98DF25)
                out[these, 0], out[these, 1] = low ^ low >> np.uint64(28), _avalanche(high)
            else:
                first, last = lane(at, 8), lane(at + n - 8, 8)
                low, high = _product(first ^ last ^ _FLIP_LOW, _P1)
                low += np.uint64(n - 1 << 54)
                last ^= _FLIP_HIGH
                high += last + (last & _LOW) * np.uint64(0x85EBCA76)
                low, over = _product(low ^ high.byteswap(), _P2)
                out[these, 0], out[these, 1] = _avalanche(low), _avalanche(over + high * _P2)
    return out


def _coded(lines: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Per token occurrence its line and word code; two hashes of 64 bits by word code. Words end at ASCII white space."""
    words = pc.ascii_split_whitespace(lines)
    sizes = pc.list_value_length(words).to_numpy(zero_copy_only=False).astype(np.int64)
    coded = words.flatten().dictionary_encode()
    codes = coded.indices.to_numpy()
    of = np.repeat(np.arange(len(sizes)), sizes)
    blank = np.flatnonzero(pc.binary_length(coded.dictionary).to_numpy() == 0)  # before and after the words of a line
    if len(blank):
        keep = codes != blank[0]
        of, codes = of[keep], codes[keep]
    hashes = _xxh3(coded.dictionary)
    return of, codes, np.ascontiguousarray(hashes[:, 0]), np.ascontiguousarray(hashes[:, 1])


def _distinct(of: np.ndarray, ranks: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(starts, lines, ranks): each line's ranks below n once, in order."""
    bits = max(1, n.bit_length())
    key = np.sort(of << bits | ranks)
    key = key[np.r_[True, key[1:] != key[:-1]]]
    of = key >> bits
    return np.flatnonzero(np.r_[True, of[1:] != of[:-1]]), of, key & ((1 << bits) - 1)


def _parts(batches: Iterator[pa.RecordBatch], most: int = 4_000_000) -> Iterator[pa.RecordBatch]:
    """Batches cut to a bounded amount of text (one text at least); the text is the last column."""
    for b in batches:
        total = np.cumsum(pc.fill_null(pc.binary_length(b.column(b.num_columns - 1)), 0).to_numpy(zero_copy_only=False))
        start = 0
        while start < len(b):
            base = total[start - 1] if start else 0
            end = max(start + 1, int(np.searchsorted(total, base + most, "right")))
            yield b.slice(start, end - start)
            start = end


def _lines(texts: pa.Array) -> tuple[pa.Array, np.ndarray, np.ndarray]:
    """(lines, their texts' places, their numbers); a null text has no lines."""
    parts = pc.split_pattern(texts, "\n")
    sizes = pc.fill_null(pc.list_value_length(parts), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    doc = np.repeat(np.arange(len(sizes)), sizes)
    return parts.flatten(), doc, np.arange(len(doc)) - np.repeat(np.cumsum(sizes) - sizes, sizes)


def count_sketch(docs: DataFrame) -> np.ndarray:
    """Counts of all words by hash bucket on a logarithmic scale: 2**SKETCH_BITS bytes whatever the input's size. docs: one column, text.

    A code over ONCE means a count of at least 2.
    """
    n, width = 1 << SKETCH_BITS, 1 << BLOCK_BITS

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker_begins("line_dedup")
        total = np.zeros(n, dtype=np.uint16)  # full at 65535, which is as good as more for an order by rarity
        for b in _parts(batches):
            _, codes, hashes, _ = _coded(b.column(0).drop_null())
            if len(codes):
                # place and count in one number, which sorts faster than places alone do with what they stand for
                both = np.sort((hashes & np.uint64(n - 1)) << np.uint64(32) | np.bincount(codes, minlength=len(hashes)).astype(np.uint64))
                at = (both >> np.uint64(32)).astype(np.int64)
                starts = np.flatnonzero(np.r_[True, at[1:] != at[:-1]])
                more = np.add.reduceat(both & np.uint64(0xFFFFFFFF), starts)
                total[at[starts]] = np.minimum(total[at[starts]] + more, 65535)
        blocks = total.reshape(-1, width)
        some = np.flatnonzero(blocks.any(1))
        yield pa.RecordBatch.from_arrays([pa.array(some), pa.array([_packed(blocks[i]) for i in some], pa.binary())], names=["block", "counts"])

    def add(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        """What one task has of each block, summed."""
        sums: dict[int, np.ndarray] = {}
        for f in frames:
            for i, c in zip(f["block"], f["counts"], strict=True):
                at, k = _unpacked(c)
                if i not in sums:
                    sums[i] = np.zeros(width, dtype=np.int64)
                sums[i][at] += k
        codes = [np.minimum(255, 8 * np.log2(x + 1.0)).astype(np.uint8).tobytes() for x in sums.values()]
        yield pd.DataFrame({"block": list(sums), "codes": codes})

    parts = docs.mapInArrow(count, "block long, counts binary")
    summed = parts.repartition("block").mapInPandas(add, "block long, codes binary")
    out = np.zeros((n // width, width), dtype=np.uint8)
    for r in summed.collect():  # at most n / width rows of width bytes
        out[r["block"]] = np.frombuffer(bytes(r["codes"]), dtype=np.uint8)
    return out.reshape(-1)


#: The code of a count of one.
ONCE = 8


def _packed(x: np.ndarray) -> bytes:
    """The counts that aren't zero, with their places."""
    at = np.flatnonzero(x)
    return at.astype("<u2").tobytes() + x[at].astype("<u2").tobytes()


def _unpacked(x: bytes) -> tuple[np.ndarray, np.ndarray]:
    n = len(x) // 4
    return np.frombuffer(x, "<u2", n).astype(np.int64), np.frombuffer(x, "<u2", n, 2 * n).astype(np.int64)


def _mixed(h: np.ndarray, seed: int) -> np.ndarray:
    with np.errstate(over="ignore"):
        x = (h ^ np.uint64(seed)) * np.uint64(0x9E3779B97F4A7C15)
        x ^= x >> np.uint64(29)
        x *= np.uint64(0xBF58476D1CE4E5B9)
        return x ^ (x >> np.uint64(32))


def line_sets(lines: pa.Array, sketch: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(which lines have tokens, their set sizes, all sets' hashes rare first, two signatures of 64 bits)."""
    of, codes, hashes, others = _coded(lines)
    if not len(of):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), *(np.zeros(0, np.uint64) for _ in range(3))
    counts = sketch[(hashes & np.uint64(len(sketch) - 1)).astype(np.int64)]
    order = np.lexsort((hashes, counts))
    rank = np.empty(len(order), dtype=np.int64)
    rank[order] = np.arange(len(order))
    starts, of, at = _distinct(of, rank[codes], len(order))
    at = order[at]
    tokens = hashes[at]
    sizes = np.diff(np.r_[starts, len(of)])
    with np.errstate(over="ignore"):
        signature = _mixed(np.add.reduceat(_mixed(tokens, 0x51), starts) + sizes.astype(np.uint64), 0xA7F3)
        second = np.add.reduceat(_mixed(others[at], 0x3D), starts)
    return of[starts], sizes, tokens, signature, second


def _row_key(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    text = F.col(text_col).cast("string")
    return df.select(F.col(id_col).cast("long").alias("id"), F.xxhash64(text).alias("row"), text.alias("text"))


_PLACE = "id long, row long, line int"


def indexed_lines(docs: DataFrame, sketch: np.ndarray, threshold: Fraction, sid_bits: int = 64) -> DataFrame:
    """(id, row, line, sid, sid2, ...): a row per line with tokens. docs: (id, row, text). sid_bits: of the first signature (fewer only to test the second).

    The first line of each set in a batch also has what the joins need (n, odd0, odd1, prefix tokens with their places in a list for
    each round of the join, min-hash bands) and times, the batch's lines with that set; for other lines these are null.
    """
    known = docs.sparkSession.sparkContext.broadcast(sketch)
    num, den = threshold.numerator, threshold.denominator

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        worker_begins("line_dedup")
        seq = TaskContext.get().partitionId() << 40  # rows are numbered apart from their places, which may repeat
        for b in _parts(batches):
            lines, doc, number = _lines(b.column(2))
            which, sizes, tokens, sig, sig2 = line_sets(lines, known.value)
            if not len(which):
                continue
            sig &= np.uint64((1 << sid_bits) - 1)
            # each set once in a batch, under its earliest line; the others only have to be counted
            doc, number = doc[which], number[which].astype(np.int32)
            null, ids, row = b.column(0).is_null().to_numpy(zero_copy_only=False), b.column(0).fill_null(0).to_numpy(), b.column(1).to_numpy()
            order = np.lexsort((number, row[doc], ids[doc], null[doc]))
            nth = np.empty(len(order), dtype=np.int64)
            nth[order] = np.arange(len(order))
            alike = np.lexsort((nth, sig2, sig))
            new = np.flatnonzero(np.r_[True, (sig[alike][1:] != sig[alike][:-1]) | (sig2[alike][1:] != sig2[alike][:-1])])
            first = alike[new]
            starts = np.r_[0, np.cumsum(sizes)[:-1]]
            bit = np.uint64(1) << (tokens & np.uint64(63))
            high = (tokens >> np.uint64(6)) & np.uint64(1)
            odd = [np.bitwise_xor.reduceat(np.where(high == k, bit, np.uint64(0)), starts) for k in (0, 1)]
            length = sizes - -(-sizes * num // den) + 1
            of = np.repeat(np.arange(len(sizes)), sizes)
            place = np.arange(len(tokens)) - starts[of]
            rare = known.value[(tokens & np.uint64(len(known.value) - 1)).astype(np.int64)] <= ONCE
            fit = sizes * den >= num * (sizes + 1)  # smaller sets resemble no other
            use = (place < length[of]) & ~rare & fit[of]
            posts = tokens & np.uint64(~127 & (1 << 64) - 1) | np.minimum(place, 127).astype(np.uint64)
            turn = (tokens >> np.uint64(7)) % np.uint64(ROUNDS)
            lists = []
            for k in range(ROUNDS):
                now = use & (turn == k)
                ends = np.r_[0, np.cumsum(np.bincount(of[now], minlength=len(sizes)))].astype(np.int32)
                lists.append(pa.ListArray.from_arrays(pa.array(ends), pa.array(posts[now].view(np.int64))))
            with np.errstate(over="ignore"):
                least = [np.minimum.reduceat(tokens * np.uint64(0x9E3779B97F4A7C15 + 2 * k * 0x1F123BB5), starts) for k in range(2 * BANDS)]
                bands = np.stack([_mixed(least[2 * k] ^ (least[2 * k + 1] << np.uint64(1)), k) for k in range(BANDS)], axis=1)
            at = pa.array(doc)
            times = np.zeros(len(sizes), dtype=np.int64)
            times[first] = np.diff(np.r_[new, len(alike)])
            only = pa.array(np.arange(len(sizes)), mask=times == 0)  # others have no payload
            payload = [
                pa.array(sizes), *(pa.array(x.view(np.int64)) for x in odd),
                *lists,
                pa.ListArray.from_arrays(pa.array(np.arange(0, BANDS * len(sizes) + 1, BANDS, dtype=np.int32)), pa.array(bands.reshape(-1).view(np.int64))),
                pa.array(times),
            ]
            yield pa.RecordBatch.from_arrays([b.column(0).take(at), b.column(1).take(at), pa.array(number), pa.array(sig.view(np.int64)), pa.array(sig2.view(np.int64)), *(x.take(only) for x in payload), pa.array(np.arange(seq, seq + len(sizes)))], names=names)
            seq += len(sizes)

    names = ["id", "row", "line", "sid", "sid2", "n", "odd0", "odd1", *(f"prefix{k}" for k in range(ROUNDS)), "bands", "times", "seq"]
    return docs.mapInArrow(run, f"{_PLACE}, sid long, sid2 long, n long, odd0 long, odd1 long, {', '.join(f'prefix{k} array<long>' for k in range(ROUNDS))}, bands array<long>, times long, seq long")


def distinct_sets(lines: DataFrame, tries: int = 8) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(sets, indexed, lines). sets(sid, first, times): each set's earliest line and number of lines; indexed: of the rows with a payload that
    of the earliest line; lines: as given, with new signatures for sets that shared one.

    A batch has sent each set once, so few rows are others than the earliest, and only the light columns are dealt out to find them.
    A hot line is as many rows as there are batches.
    """
    for _ in range(tries):
        some = lines.where("times IS NOT NULL")
        light = some.select("sid", "sid2", F.struct(F.col("id").isNull().alias("no_id"), "id", "row", "line", "seq").alias("place"), "times")
        # hardly two rows of a task are of one set, so they are dealt out as they are: aggregates of a task would only sort them once more
        sets = light.repartition("sid").groupBy("sid").agg(F.min("place").alias("first"), F.sum("times").alias("times"), F.count("*").alias("rows"), F.min("sid2").alias("low"), F.max("sid2").alias("high"))
        sets = stored(sets, "line-sets")
        shared = cut(sets.where("low <> high").select("sid", F.lit(True).alias("shared")))
        n = shared.count()
        if not n:
            break
        shared = F.broadcast(shared) if n <= BROADCAST_ROWS else shared
        again = F.when(F.col("shared"), F.xxhash64("sid", "sid2")).otherwise(F.col("sid"))
        lines = lines.join(shared, "sid", "left").withColumn("sid", again).drop("shared")
    else:
        raise RuntimeError("different lines still share a signature")
    again = light.join(sets.where("rows > 1").select("sid", F.col("first.seq").alias("held")), "sid")
    others = cut(again.where(F.col("place.seq") != F.col("held")).select(F.col("place.seq").alias("seq")))
    few = F.broadcast(others) if others.count() <= BROADCAST_ROWS else others
    first = F.struct("first.no_id", "first.id", "first.row", "first.line").alias("first")
    return sets.select("sid", first, "times"), some.join(few, "seq", "left_anti"), lines


def _alike(threshold: Fraction, nx: str, ny: str, apart: str) -> str:
    """SQL for the length filter, and that sets so far apart at least may still overlap enough: o >= t / (1 + t) (nx + ny), without divisions."""
    num, den = threshold.numerator, threshold.denominator
    enough = f"shiftright({nx} + {ny} - ({apart}), 1) * {num + den} >= ({nx} + {ny}) * {num}"
    return f"least({nx}, {ny}) * {den} >= greatest({nx}, {ny}) * {num} AND {enough}"


def leader_pairs(sets: DataFrame, threshold: Fraction) -> DataFrame:
    """(x, y): each set y with the earliest set x of its min-hash keys, where the filters let them be similar.

    A row carries its size and 47 of its parity bits in one number, so that no join has to bring them; of documents of one id
    any set may lead, which is as good.
    """
    w = F.shiftleft(F.least("n", F.lit(65535)), 47).bitwiseOR(F.col("odd0").bitwiseAND(F.lit((1 << 47) - 1)))
    num, den = threshold.numerator, threshold.denominator
    b = sets.where(F.col("n") * den >= num * (F.col("n") + 1)).select("sid", F.coalesce("id", F.lit(2**63 - 1)).alias("at"), w.alias("w"), F.explode(F.array_distinct("bands")).alias("band"))
    lead = b.groupBy("band").agg(F.min_by("sid", "at").alias("x"), F.min_by("w", "at").alias("wx"), F.count("*").alias("k")).where("k > 1").select("band", "x", "wx")
    nx, ny = "shiftrightunsigned(wx, 47)", "shiftrightunsigned(w, 47)"
    near = _alike(threshold, nx, ny, f"bit_count((wx ^ w) & {(1 << 47) - 1}L)")
    # sizes that were cut at 65535 pass: only pairs to be verified come from here
    return b.join(lead, "band").where(f"x <> sid AND (greatest({nx}, {ny}) = 65535 OR ({near}))").select("x", F.col("sid").alias("y")).distinct()


def candidate_pairs(sets: DataFrame, threshold: Fraction, part: int) -> DataFrame:
    """(x, y): pairs of sets of which one at least is open and that pass all filters. sets: (sid, n, odd0, odd1, prefix0.., open).

    The posting's number holds the set's size, the token's place, whether the posting stands for the smaller set of a pair (in the
    set's own size class, within its short prefix), and whether the set is open. Both sides of the join are the same postings, so that they are dealt out once; what would tell the sides
    apart before the join (the own class of x) is therefore written as a condition on both. Tokens are taken in rounds (part), so that
    the disk holds the postings of one round; a token is known by 57 bits, the others are its place.
    """
    num, den = threshold.numerator, threshold.denominator
    size_class = "cast(log2({0}) + 1e-9 as int)"
    s = sets.withColumn("hi", F.expr(size_class.format("n"))).withColumn("lo", F.expr(size_class.format(f"((n * {num} + {den - 1}) div {den})")))
    post = s.select("sid", "n", "odd0", "odd1", "open", "hi", F.sequence("lo", "hi").alias("classes"), F.explode(f"prefix{part}").alias("t"))
    post = post.select("sid", "n", "odd0", "odd1", "open", "hi", F.explode("classes").alias("class"), F.col("t").bitwiseAND(F.lit(~127)).alias("t"), F.col("t").bitwiseAND(F.lit(127)).alias("i"))
    # of two sets the smaller one x overlaps by 2t / (1 + t) of its size at least, so it is found by a shorter prefix
    short = f"n - (n * {2 * num} + {num + den - 1}) div {num + den} + 1"
    word = f"n * 1024 + i * 4 + if(class = hi AND (i < {short} OR i = 127), 2, 0) + if(open, 1, 0)"
    # none of these is null; that it's said saves the join's inner loop the checks
    post = post.select(F.xxhash64("t", "class").alias("key"), *(F.coalesce(c, F.lit(0)).alias(k) for k, c in (("sid", F.col("sid")), ("w", F.expr(word)), ("odd0", F.col("odd0")), ("odd1", F.col("odd1")))))
    x = post.select(F.col("key").alias("kx"), F.col("sid").alias("x"), F.col("w").alias("wx"), F.col("odd0").alias("p0"), F.col("odd1").alias("p1"))
    y = post.select(F.col("key").alias("ky"), F.col("sid").alias("y"), F.col("w").alias("wy"), F.col("odd0").alias("q0"), F.col("odd1").alias("q1"))
    nx, ny, i, j = "shiftright(wx, 10)", "shiftright(wy, 10)", "(shiftright(wx, 2) & 255)", "(shiftright(wy, 2) & 255)"
    near = _alike(threshold, nx, ny, "bit_count(p0 ^ q0) + bit_count(p1 ^ q1)")
    # places are cut at 127, where the bound that they give is only weaker
    rest = f"least({nx} - {i}, {ny} - {j})"
    met = x.join(
        y,
        F.expr(
            f"kx = ky AND (wx & 2) + (wy & 0) = 2 AND {nx} <= {ny} AND ({nx} < {ny} OR x < y) AND x <> y"
            f" AND ((wx | wy) & 1) = 1 AND {rest} * {num + den} >= ({nx} + {ny}) * {num} AND {near}"
        ),
    )
    return met.select("x", "y").distinct()


def similar(pairs: DataFrame, sets: DataFrame, docs: DataFrame, threshold: Fraction) -> DataFrame:
    """(sid): sets of the pairs that have an earlier set of enough similarity among them."""
    pairs = cut(pairs)
    both = cut(pairs.select(F.col("x").alias("sid")).unionAll(pairs.select(F.col("y").alias("sid"))).distinct())
    both = F.broadcast(both) if both.count() <= BROADCAST_ROWS else both
    wanted = cut(sets.select("sid", "first").join(both, "sid"))
    tokens = cut(token_sets(docs, wanted))
    tx, ty = (tokens.select(F.col("sid").alias(k), F.col("tokens").alias(f"t{k}"), F.col("first").alias(f"f{k}")) for k in "xy")
    common = F.size(F.array_intersect("tx", "ty"))
    alike = pairs.join(tx, "x").join(ty, "y").where(common * (threshold.numerator + threshold.denominator) >= threshold.numerator * (F.size("tx") + F.size("ty")))
    return alike.select(F.when(F.col("fx") < F.col("fy"), F.col("y")).otherwise(F.col("x")).alias("sid")).distinct()


class _Bloom:
    """A fixed-size filter of ids, from their hashes; built in the cluster block by block."""

    BITS, BLOCK = 1 << 24, 1 << 15

    @classmethod
    def places(cls, h: np.ndarray) -> list[np.ndarray]:
        h = h.view(np.uint64)
        return [(_mixed(h, s) & np.uint64(cls.BITS - 1)).astype(np.int64) for s in (1, 2, 3)]

    @classmethod
    def of(cls, rows: DataFrame) -> np.ndarray:
        """rows: one long column."""

        def mark(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            places = [np.unique(np.concatenate(cls.places(f.iloc[:, 0].to_numpy(dtype=np.int64)))) for f in frames if len(f)]
            at = np.unique(np.concatenate(places)) if places else np.zeros(0, np.int64)
            yield pd.DataFrame({"block": at // cls.BLOCK, "at": at % cls.BLOCK})

        def join(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            bits: dict[int, np.ndarray] = {}
            for f in frames:
                for i, g in f.groupby("block")["at"]:
                    bits.setdefault(i, np.zeros(cls.BLOCK, np.uint8))[g.to_numpy()] = 1
            yield pd.DataFrame({"block": list(bits), "bits": [np.packbits(x).tobytes() for x in bits.values()]})

        made = rows.mapInPandas(mark, "block long, at long").distinct().repartition("block").mapInPandas(join, "block long, bits binary")
        out = np.zeros((cls.BITS // cls.BLOCK, cls.BLOCK // 8), dtype=np.uint8)
        for r in made.collect():  # BITS / BLOCK rows of BLOCK / 8 bytes
            out[r["block"]] = np.frombuffer(bytes(r["bits"]), dtype=np.uint8)
        return out.reshape(-1)

    @classmethod
    def has(cls, bits: np.ndarray, h: np.ndarray) -> np.ndarray:
        return np.logical_and.reduce([(bits[p >> 3] >> (7 - (p & 7)) & 1).astype(bool) for p in cls.places(h)])


#: An odd number below 2**30: a line's number times it changes its text's hash, without overflow in SQL.
_LINE_STEP = 1061846037


def token_sets(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """(sid, tokens, first) of the wanted sets, each from its first line. wanted: (sid, first struct<.., id, row, line>).

    A Bloom filter of the wanted lines goes to all tasks; only lines that pass it are tokenised, and the join drops the few that pass
    it by chance.
    """
    key = F.col("first.row").bitwiseXOR(F.col("first.line").cast("long") * _LINE_STEP)
    bloom = docs.sparkSession.sparkContext.broadcast(_Bloom.of(wanted.select(key.alias("key")).distinct()))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker_begins("line_dedup")
        for b in _parts(batches):
            lines, doc, number = _lines(b.column(2))
            if not len(doc):
                continue
            keep = np.flatnonzero(_Bloom.has(bloom.value, b.column(1).to_numpy()[doc] ^ (number * np.int64(_LINE_STEP))))
            of, codes, hashes, _ = _coded(lines.take(pa.array(keep)))
            if len(of):
                starts, of, at = _distinct(of, codes.astype(np.int64), len(hashes))  # order within a set doesn't matter here
                which = keep[of[starts]]
                doc, number = doc[which], number[which]
                sets = pa.ListArray.from_arrays(pa.array(np.r_[starts, len(of)].astype(np.int32)), pa.array(hashes[at].view(np.int64)))
                yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(doc)), b.column(1).take(pa.array(doc)), pa.array(number.astype(np.int32)), sets], names=["id", "row", "line", "tokens"])

    texts = wanted.select(F.col("first.row").alias("row")).distinct()
    if wanted.count() <= BROADCAST_ROWS:  # then other texts need not go to Python at all
        docs = docs.join(F.broadcast(texts), "row", "left_semi").select("id", "row", "text")
    read = docs.mapInArrow(run, f"{_PLACE}, tokens array<long>").alias("r")
    w = wanted.select("sid", "first", F.col("first.id").alias("id"), F.col("first.row").alias("row"), F.col("first.line").alias("line")).alias("w")
    same = (F.col("r.row") == F.col("w.row")) & (F.col("r.line") == F.col("w.line")) & F.col("r.id").eqNullSafe(F.col("w.id"))
    return read.join(w, same).select("sid", "tokens", "first")


def repeated_lines(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", threshold: float | str = "0.8") -> DataFrame:
    """(id, row, line) of each line to remove; row is xxhash64 of the text, which tells apart texts of one id."""
    return _repeated(df, id_col, text_col, threshold).distinct()


def _repeated(df: DataFrame, id_col: str, text_col: str, threshold: float | str, sid_bits: int = 64) -> DataFrame:
    """repeated_lines(), where lines of rows that repeat come as often as the rows."""
    limit, spark = Fraction(str(threshold)), df.sparkSession
    small_batches(spark)
    docs = _row_key(df, id_col, text_col)
    sketch = count_sketch(docs.select("text"))
    place = F.struct(F.col("id").isNull().alias("no_id"), "id", "row", "line")
    hashes = ("sid", "sid2", "odd0", "odd1", "seq", *(f"{c}.list.element" for c in ("bands", *(f"prefix{k}" for k in range(ROUNDS)))))
    lines = stored(indexed_lines(docs, sketch, limit, sid_bits), "lines", plain=hashes)
    sets, indexed, lines = distinct_sets(lines)
    release(spark)
    early = cut(similar(leader_pairs(indexed, limit), sets, docs, limit))
    release(spark)
    # a checked bound decides how the flag comes to the sets
    done = early.select("sid", F.lit(True).alias("done"))
    done = F.broadcast(done) if early.count() <= BROADCAST_ROWS else done
    opened = indexed.join(done, "sid", "left").withColumn("open", F.col("done").isNull())
    parts = []
    for k in range(ROUNDS):
        parts.append(cut(candidate_pairs(opened, limit, k)))
        release(spark)
    pairs = parts[0]
    for p in parts[1:]:
        pairs = pairs.unionAll(p)
    late = cut(similar(pairs.distinct(), sets, docs, limit))
    release(spark)
    decided = early.unionAll(late).distinct().select("sid", F.lit(True).alias("decided"))
    limits = sets.select("sid", "first", "times").join(decided, "sid", "left").where("times > 1 OR decided")
    goes = F.coalesce(F.col("decided"), F.lit(False)) | (place > F.col("first"))
    # sets with most lines come to the lines, of which each other set has a bounded number
    total = sets.agg(F.sum("times")).first()[0] or 0
    often = max(1000, -(-total // HOT_MOST))
    hot = F.broadcast(limits.where(F.col("times") >= often).select("sid", "first", "decided", F.lit(True).alias("hot")))
    every = lines.select("id", "row", "line", "sid").join(hot, "sid", "left")
    rest = every.where("hot IS NULL").select("id", "row", "line", "sid").join(limits.where(F.col("times") < often), "sid")
    return every.where(F.col("hot") & goes).select("id", "row", "line").unionAll(rest.where(goes).select("id", "row", "line"))


def removed_by_document(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", threshold: float | str = "0.8") -> DataFrame:
    """One row per (id, text) that loses lines: id, row, removed array<int> in order."""
    gone = _repeated(df, id_col, text_col, threshold)
    return gone.groupBy("id", "row").agg(F.sort_array(F.collect_set("line")).alias("removed"))


def without_repeated_lines(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", threshold: float | str = "0.8") -> DataFrame:
    """df with the same rows and columns, its texts without their repeated lines (null stays null)."""
    gone = removed_by_document(df, id_col, text_col, threshold).select(F.col("id").alias("__id"), F.col("row").alias("__row"), F.col("removed").alias("__removed"))
    text = F.col(text_col).cast("string")
    joined = df.join(gone, (F.xxhash64(text) == F.col("__row")) & F.col(id_col).cast("long").eqNullSafe(F.col("__id")), "left")
    loses = F.col("__removed").isNotNull()
    # texts that lose nothing don't go to Python
    new = F.when(loses, _without(F.when(loses, text), F.col("__removed"))).otherwise(text)
    return joined.select(*(new.alias(c) if c == text_col else F.col(f"`{c}`") for c in df.columns))


@F.arrow_udf(StringType())
def _without(texts: pa.Array, removed: pa.Array) -> pa.Array:
    """Each text without the lines of these numbers, in one pass over its lines."""
    out = []
    for text, gone in zip(texts.to_pylist(), removed.to_pylist(), strict=True):
        if text is not None:
            lines, keep = text.split("\n"), np.ones(text.count("\n") + 1, dtype=bool)
            keep[gone] = False
            text = "\n".join(itertools.compress(lines, keep.tolist()))
        out.append(text)
    return pa.array(out, pa.string())
