"""Language identification by prediction with partial matching (operator 9).

One byte context tree per language, order 0 to 3, frozen after training. A symbol that a context has seen costs
-log2(c/(t+d)); otherwise an escape of -log2(d/(t+d)) leads to the context one byte shorter, down to 8 bits a byte (t symbols
seen, d distinct). Contexts seen less than ``LEAST`` times aren't kept. A tree is stored as sorted arrays of the (context,
byte) pairs that it has seen, so memory follows the samples and not their alphabets. Frozen statistics make a cost a function of
the last three bytes and the byte itself: each distinct group of four in a block of texts is priced once per language, and
the texts add up the prices. The language with the shortest code wins (ties: the first by name); the score is its
posterior under equal priors.

Training takes a bounded sample: per language the first ``sample_bytes`` bytes of the ``sample_rows`` documents of smallest hashed
id; nothing else is bounded. Null text or no letter: ``und`` with score 0. No language learned, or an empty training
table: ``und``. Repeated rows count as often as they stand. Very long texts are scored whole, in blocks. Made columns
come after the ones kept; a kept column of a made name is an error of the caller, others can't clash.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import small_batches, worker_begins

ORDER, LEAST = 3, 2
#: Bytes of text that are priced together.
BLOCK = 1 << 20


class _Tree:
    """One language: per order the sorted contexts with their escape costs, and the sorted (context, byte) pairs with their costs."""

    def __init__(self, x: np.ndarray, size: int):
        self.levels = []
        for k in range(ORDER + 1):
            at = contexts(x, k, size)
            pair, c = np.unique(at * size + x[k:], return_counts=True)
            ctx, first = np.unique(pair // size, return_index=True)
            d = np.diff(np.r_[first, len(pair)])
            t = np.add.reduceat(c, first) if len(first) else np.zeros(0, np.int64)
            live = t >= (LEAST if k else 1)
            total = np.repeat(t + d, d)
            keep = np.repeat(live, d)
            own = np.log2(total) - np.log2(c)
            escape = np.log2(t + d) - np.log2(d)
            self.levels.append((ctx[live], escape[live].astype(np.float32), pair[keep], own[keep].astype(np.float32)))

    def price(self, context: np.ndarray, symbol: np.ndarray, size: int) -> np.ndarray:
        """Code length of each symbol after its context of ORDER symbols."""
        out, open_ = np.zeros(len(symbol)), np.arange(len(symbol))
        for k in range(ORDER, -1, -1):
            ctx, escape, pair, own = self.levels[k]
            here = context[open_] % size**k
            at, hit = _find(pair, here * size + symbol[open_])
            out[open_[hit]] += own[at[hit]]
            miss = ~hit
            at, known = _find(ctx, here[miss])
            open_ = open_[miss]
            out[open_[known]] += escape[at[known]]
        out[open_] += 8.0
        return out


def _find(keys: np.ndarray, wanted: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(place, whether it is there) of each wanted number in the sorted keys."""
    if not len(keys):
        return np.zeros(len(wanted), np.int64), np.zeros(len(wanted), bool)
    at = np.minimum(np.searchsorted(keys, wanted), len(keys) - 1)
    return at, keys[at] == wanted


def _distinct(codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(distinct codes in order, which of them each code is): a sort of plain numbers that carry their places, much faster than an argsort.

    A code takes at most 33 bits and a place in a block at most 22.
    """
    bits = max(1, len(codes).bit_length())
    key = np.sort(codes << bits | np.arange(len(codes)))
    code, place = key >> bits, key & ((1 << bits) - 1)
    new = np.r_[True, code[1:] != code[:-1]][: len(code)]
    which = np.empty(len(codes), dtype=np.int32)
    which[place] = np.cumsum(new, dtype=np.int32) - 1
    return code[new], which


def contexts(x: np.ndarray, k: int, size: int) -> np.ndarray:
    """For each symbol from the k-th on, the k before it as one number, the oldest first."""
    out = np.zeros(max(0, len(x) - k), dtype=np.int64)
    for j in range(k):
        out = out * size + x[j : j + len(out)]
    return out


class ContextTrees:
    """The trees of all languages over one alphabet: bytes that no sample has share a symbol, and one more stands for the start of a text."""

    def __init__(self, samples: dict[str, list[bytes]]):
        self.languages = sorted(samples)
        data = [np.frombuffer(b"\n".join(samples[lang]), dtype=np.uint8) for lang in self.languages]
        seen = np.unique(np.concatenate([*data, np.zeros(0, np.uint8)]))
        self.classes = np.full(256, len(seen) + 1, dtype=np.int64)
        self.classes[seen] = np.arange(len(seen))
        self.start, self.size = len(seen), len(seen) + 2
        self.trees = [_Tree(self.classes[x], self.size) for x in data]

    def bits(self, texts: list[bytes]) -> np.ndarray:
        """[text, language]: exact code length of each whole text."""
        total = np.zeros((len(texts), len(self.languages)))
        parts: list[tuple[int, np.ndarray]] = []
        held = 0
        for i, text in enumerate(texts):
            raw, tail = np.frombuffer(text, dtype=np.uint8), np.full(ORDER, self.start, dtype=np.int64)
            for j in range(0, len(raw), BLOCK):
                x = np.concatenate([tail, self.classes[raw[j : j + BLOCK]]])
                tail = x[-ORDER:]
                parts.append((i, x))
                held += len(x)
                if held >= BLOCK:
                    self._add(parts, total)
                    parts, held = [], 0
        self._add(parts, total)
        return total

    def _add(self, parts: list[tuple[int, np.ndarray]], total: np.ndarray) -> None:
        if not parts:
            return
        codes = np.concatenate([contexts(x, ORDER, self.size) * self.size + x[ORDER:] for _, x in parts])
        known, which = _distinct(codes)
        ends = np.cumsum([len(x) - ORDER for _, x in parts])
        for lang, tree in enumerate(self.trees):
            price = tree.price(known // self.size, known % self.size, self.size)[which]
            sums = np.add.reduceat(price, np.r_[0, ends[:-1]])
            np.add.at(total[:, lang], [i for i, _ in parts], sums)


def sampled(df: DataFrame, lang_col: str, id_col: str, text_col: str, sample_rows: int, sample_bytes: int) -> dict[str, list[bytes]]:
    """The training texts by language: at most sample_rows rows, of each at most the first sample_bytes bytes."""
    h = F.xxhash64(F.col(id_col).cast("string"))
    fit = df.where(F.col(lang_col).isNotNull() & F.col(text_col).isNotNull())
    fit = fit.select(F.col(lang_col).alias("lang"), h.alias("h"), F.substring(F.col(text_col).cast("binary"), 1, sample_bytes).alias("text"))
    counts = {r["lang"]: r["n"] for r in fit.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    # a threshold on the hash leaves some more rows than are wanted, whatever the input's size
    wanted = F.lit(False)
    for lang, n in sorted(counts.items()):
        share = min(1.0, (sample_rows + 6 * sample_rows**0.5 + 20) / n)
        wanted = wanted | ((F.col("lang") == lang) & (F.col("h") <= int(-(2**63) + min(2**64 - 1, share * 2**64))))
    rows = fit.where(wanted).collect() if counts else []
    out: dict[str, list[tuple]] = {}
    for r in rows:
        out.setdefault(r["lang"], []).append((r["h"], bytes(r["text"])))
    return {lang: [t for _, t in sorted(x)[:sample_rows]] for lang, x in out.items()}


def learn(df: DataFrame, lang_col: str = "lang", id_col: str = "doc_id", text_col: str = "text", sample_rows: int = 300, sample_bytes: int = 16_384) -> ContextTrees:
    return ContextTrees(sampled(df, lang_col, id_col, text_col, sample_rows, sample_bytes))


def predict(df: DataFrame, trees: ContextTrees, text_col: str = "text", keep: tuple[str | Column, ...] = ()) -> DataFrame:
    """The columns in keep, then lang_pred string, score double, bits_per_byte double."""
    small_batches(df.sparkSession)
    model = df.sparkSession.sparkContext.broadcast(trees)
    # a text that is kept goes to Python once
    first = 0 if text_col in [c for c in keep if isinstance(c, str)] and df.schema[text_col].dataType.simpleString() == "string" else 1
    inner = df.select(*[F.col(text_col).cast("string").alias("__text")] * first, *keep)
    at = 0 if first else [c if isinstance(c, str) else None for c in keep].index(text_col)
    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in inner.schema.fields[first:]), "lang_pred string", "score double", "bits_per_byte double"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker_begins("ppm")
        t = model.value
        for b in batches:
            texts = b.column(at).to_pylist()
            some = [i for i, x in enumerate(texts) if x is not None and t.languages and any(map(str.isalpha, x))]
            lang, score, per = ["und"] * len(texts), [0.0] * len(texts), [None] * len(texts)
            raw = [texts[i].encode() for i in some]
            for i, x, bits in zip(some, raw, t.bits(raw), strict=True):
                best = int(bits.argmin())
                lang[i], score[i], per[i] = t.languages[best], float(1 / np.exp2(np.maximum(bits[best] - bits, -1000)).sum()), float(bits[best] / len(x))
            yield pa.RecordBatch.from_arrays([*b.columns[first:], pa.array(lang, pa.string()), pa.array(score, pa.float64()), pa.array(per, pa.float64())], names=names)

    names = [*inner.columns[first:], "lang_pred", "score", "bits_per_byte"]
    return inner.mapInArrow(run, schema)
