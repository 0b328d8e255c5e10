"""SentencePiece encoding and decoding (operator 1).

Merge-type vocabularies are applied by an agenda of adjacent symbol pairs ordered by score, ties to the left. No piece
holds the space mark after another character, so merges never leave a chunk (a run of spaces with the word after it, or line feeds):
each Arrow batch is cut into chunks, its distinct chunks are encoded once and compared with the sentencepiece library,
and the texts are put together from them. Short chunks of a batch share one vectorised agenda, long ones use a heap.
A text that has a chunk on which both disagree takes the library's ids, and its row says so (``from_library`` true).

Null text: treated as empty. Empty text: no ids but the end id. Repeated rows, ties: each row by itself. Very long
texts: memory in proportion to the text, beside a cache of chunks that is bounded by their number and characters.
Other columns are not read, so none can clash. Empty table: no rows.
"""

from __future__ import annotations

import hashlib
import heapq
import re
from collections.abc import Iterator
from functools import lru_cache
from itertools import chain, islice

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import small_batches, worker_begins

MARK = "▁"
#: Chunks of more symbols than this use the heap.
SHORT = 64
#: A worker keeps the ids of at most so many chunks, of so many characters together, between batches.
CACHE, CACHE_CHARS = 200_000, 8_000_000


class MergeVocabulary:
    """The merge table of a sentencepiece model: which adjacent pairs of symbols may join, and with which score."""

    def __init__(self, path: str):
        import sentencepiece
        from sentencepiece import sentencepiece_model_pb2 as proto

        self.library = sentencepiece.SentencePieceProcessor(model_file=path)
        model = proto.ModelProto()
        with open(path, "rb") as f:
            model.ParseFromString(f.read())
        if model.trainer_spec.model_type != 2 or model.normalizer_spec.precompiled_charsmap:
            raise ValueError("a merge-type model without character normalisation is needed")
        normalizer = model.normalizer_spec
        if normalizer.remove_extra_whitespaces or not normalizer.add_dummy_prefix or not normalizer.escape_whitespaces or model.trainer_spec.treat_whitespace_as_suffix:
            raise ValueError("spaces must be kept, marked, and one put in front")
        if any(p.type == 4 for p in model.pieces):
            raise ValueError("pieces that users have defined aren't merged by score")
        normal = {p.piece: i for i, p in enumerate(model.pieces) if p.type == 1}
        if any(MARK in p.lstrip(MARK) for p in normal):
            raise ValueError("pieces with an inner space mark can't be applied by chunk")
        self.end_id = self.library.eos_id()
        self.unknown = self.library.unk_id()
        self.bytes = [self.library.piece_to_id(f"<0x{b:02X}>") for b in range(256)] if model.trainer_spec.byte_fallback else None
        #: Symbols: pieces by their id, other characters that pieces are made of after them.
        self.symbol = dict(normal)
        for p in normal:
            for c in p:
                self.symbol.setdefault(c, len(model.pieces) + len(self.symbol))
        self.real = len(model.pieces)
        pairs: dict[tuple[int, int], int] = {}
        for p, i in normal.items():
            for k in range(1, len(p)):
                a, b = self.symbol.get(p[:k]), self.symbol.get(p[k:])
                if a is not None and b is not None:
                    pairs[a, b] = i
        score = np.array([p.score for p in model.pieces])
        rank = np.empty(len(score), dtype=np.int32)
        rank[np.argsort(-score, kind="stable")] = np.arange(len(score))
        self.rank, self.merge = rank, pairs
        self.width = max(self.symbol.values(), default=0) + 2
        self._table(np.array([a * self.width + b for a, b in pairs], dtype=np.int64), np.array(list(pairs.values()), dtype=np.int32))
        self.nothing = np.int32(len(score))
        self.by_code = np.full(0x110000, -1, dtype=np.int32)
        for c, i in self.symbol.items():
            if len(c) == 1:
                self.by_code[ord(c)] = i
        # line feeds are in no piece of common vocabularies: then chunks end at them too
        own = "" if "\n" in self.symbol else "\n"
        self.chunk = re.compile(f"{MARK}*[^{MARK}{own}]+|{MARK}+" + f"|{own}+" * bool(own))
        self.forget()

    def forget(self) -> None:
        """Empty the cache of encoded chunks."""
        self.known: dict[str, int] = {}
        self.ids: list[list[int]] = []
        self.said: list[str] = []
        self.bad: set[int] = set()
        self.chars = 0

    def by_heap(self, chunk: str) -> list[int]:
        """Ids of one chunk: the agenda as a heap of (rank, left position)."""
        sym = [self.symbol.get(c, -1) for c in chunk]
        text = list(chunk)
        left, right = list(range(-1, len(sym) - 1)), [*range(1, len(sym)), -1]
        agenda: list[tuple[int, int, int, int, int]] = []

        def offer(i: int, j: int) -> None:
            if i >= 0 and j >= 0 and (new := self.merge.get((sym[i], sym[j]))) is not None:
                heapq.heappush(agenda, (int(self.rank[new]), i, j, new, len(text[i]) + len(text[j])))

        for i in range(len(sym) - 1):
            offer(i, i + 1)
        while agenda:
            _, i, j, new, size = heapq.heappop(agenda)
            if not text[i] or not text[j] or right[i] != j or len(text[i]) + len(text[j]) != size:
                continue
            text[i], text[j], sym[i] = text[i] + text[j], "", new
            right[i] = right[j]
            if right[i] >= 0:
                left[right[i]] = i
            offer(left[i], i)
            offer(i, right[i])
        return self._ids(zip(sym, text, strict=True))

    def _ids(self, symbols) -> list[int]:
        out: list[int] = []
        for s, t in symbols:
            if not t:
                continue
            if 0 <= s < self.real:
                out.append(s)
            elif self.bytes:
                out += [self.bytes[b] for b in t.encode()]
            else:
                out.append(self.unknown)
        return out

    def _table(self, keys: np.ndarray, values: np.ndarray) -> None:
        """An open-addressed table of pairs, for lookups by gathering."""
        self.slots = np.int64((1 << max(4, int(len(keys)).bit_length() + 3)) - 1)
        self.slot_key = np.full(self.slots + 1, -1, dtype=np.int64)
        self.slot_value = np.full(self.slots + 1, -1, dtype=np.int32)
        self.probes, rest = 0, np.arange(len(keys))
        while len(rest):
            at = (self._slot(keys[rest]) + self.probes) & self.slots
            free = rest[self.slot_key[at] == -1]
            at = at[self.slot_key[at] == -1]
            at, first = np.unique(at, return_index=True)
            self.slot_key[at], self.slot_value[at] = keys[free[first]], values[free[first]]
            rest, self.probes = np.setdiff1d(rest, free[first]), self.probes + 1

    def _slot(self, key: np.ndarray) -> np.ndarray:
        return ((key * np.int64(0x2545F4914F6CDD1D)) >> np.int64(30)) & self.slots

    def _offers(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """The piece that each pair makes, or -1."""
        key = np.where((a >= 0) & (b >= 0), a.astype(np.int64) * self.width + b, -2)
        at = self._slot(key)
        found = self.slot_key[at]
        out = np.where(found == key, self.slot_value[at], np.int32(-1))
        open_ = np.flatnonzero((found != key) & (found != -1))
        for d in range(1, self.probes):
            if not len(open_):
                break
            at = (self._slot(key[open_]) + d) & self.slots
            found = self.slot_key[at]
            hit = found == key[open_]
            out[open_[hit]] = self.slot_value[at[hit]]
            open_ = open_[~hit & (found != -1)]
        return out

    def together(self, chunks: list[str]) -> list[list[int]]:
        """Ids of many short chunks: in each round every chunk takes the first entry of its own agenda."""
        if not chunks:
            return []
        chars = "".join(chunks)
        sizes = np.fromiter(map(len, chunks), dtype=np.int64, count=len(chunks))
        of = np.repeat(np.arange(len(chunks), dtype=np.int32), sizes)
        sym = self.by_code[np.frombuffer(chars.encode("utf-32-le", "surrogatepass"), dtype="<u4")]
        first = np.arange(len(sym), dtype=np.int32)  # the character with which a symbol begins
        done_of, done_sym, done_first = [], [], []
        pair = np.full(len(sym), -1, dtype=np.int32)
        same = of[1:] == of[:-1]
        pair[:-1][same] = self._offers(sym[:-1][same], sym[1:][same])
        while len(sym):
            rank = np.where(pair >= 0, self.rank[pair], self.nothing)
            starts = np.flatnonzero(np.r_[True, of[1:] != of[:-1]])
            best = np.minimum.reduceat(rank, starts)
            best = np.repeat(best, np.diff(np.r_[starts, len(sym)]))
            live = best < self.nothing
            if not live.all():  # these chunks are finished
                done_of.append(of[~live])
                done_sym.append(sym[~live])
                done_first.append(first[~live])
                of, sym, first, pair, rank, best = (x[live] for x in (of, sym, first, pair, rank, best))
                if not len(sym):
                    break
            hit = np.flatnonzero(rank == best)
            hit = hit[np.r_[True, of[hit[1:]] != of[hit[:-1]]]]  # the leftmost of each chunk
            sym[hit] = pair[hit]
            keep = np.ones(len(sym), dtype=bool)
            keep[hit + 1] = False
            place = np.cumsum(keep) - 1
            of, sym, first, pair = of[keep], sym[keep], first[keep], pair[keep]
            at = place[hit]
            for i in (at, at[at > 0] - 1):
                j = np.minimum(i + 1, len(sym) - 1)
                inside = (j > i) & (of[i] == of[j])
                pair[i] = np.where(inside, self._offers(sym[i], sym[j]), -1)
        of, sym, first = np.concatenate(done_of), np.concatenate(done_sym), np.concatenate(done_first)
        order = np.argsort(first)
        of, sym, first = of[order], sym[order], first[order]
        cuts = np.searchsorted(of, np.arange(len(chunks) + 1))
        odd = set(of[(sym < 0) | (sym >= self.real)].tolist())
        cuts = cuts.tolist()
        flat, ends = sym.tolist(), np.append(first[1:], len(chars))
        out = []
        for c in range(len(chunks)):
            a, b = cuts[c], cuts[c + 1]
            if c in odd:
                out.append(self._ids((flat[i], chars[first[i] : ends[i]]) for i in range(a, b)))
            else:
                out.append(flat[a:b])
        return out

    def chunks(self, text: str) -> list[str]:
        return self.chunk.findall(MARK + text.replace(" ", MARK)) if text else []

    def encode(self, text: str) -> list[int]:
        """Ids of one text without the end id, by heap alone."""
        return list(chain.from_iterable(map(self.by_heap, self.chunks(text))))

    def encode_chunks(self, chunks: list[str]) -> tuple[list[list[int]], list[bool]]:
        """Ids of each chunk, and whether the library gives the same for it."""
        if not chunks:
            return [], []
        short = [c for c in chunks if len(c) <= SHORT]
        found = dict(zip(short, self.together(short), strict=True))
        ids = [found[c] if c in found else self.by_heap(c) for c in chunks]
        # the library itself puts one mark in front; where a chunk has none, a line feed keeps it apart
        library = self.library.encode([c[1:].replace(MARK, " ") if c[0] == MARK else "\n" + c for c in chunks], num_threads=1)
        skip = 1 + (len(self.library.encode("\n")) - 1)
        return ids, [a == (b if c[0] == MARK else b[skip:]) or c == MARK for a, b, c in zip(ids, library, chunks, strict=True)]


@lru_cache(maxsize=4)
def vocabulary(path: str) -> MergeVocabulary:
    return MergeVocabulary(path)


def encode_texts(voc: MergeVocabulary, texts: list[str | None], digests: bool = True) -> list[list[int] | None]:
    """For each text the places of its chunks in voc.ids; None where the library's ids hold."""
    if len(voc.known) > CACHE or voc.chars > CACHE_CHARS or digests and len(voc.said) < len(voc.ids):
        voc.forget()
    known = voc.known
    cut = [[known.setdefault(c, len(known)) for c in voc.chunks(t or "")] for t in texts]
    fresh = list(islice(known, len(voc.ids), None))
    ids, agreed = voc.encode_chunks(fresh)
    voc.bad.update(len(voc.ids) + i for i, ok in enumerate(agreed) if not ok)
    voc.ids += ids
    voc.chars += sum(map(len, fresh))
    if digests:
        voc.said += [" ".join(map(str, x)) for x in ids]
    return [None if voc.bad and not voc.bad.isdisjoint(parts) else parts for parts in cut]


def _batches(batches: Iterator[pa.RecordBatch], most_chars: int) -> Iterator[pa.RecordBatch]:
    """Batches of bounded text: one of many long texts is taken in parts."""
    for b in batches:
        sizes = np.diff(np.asarray(b.column(1).cast(pa.large_string()).buffers()[1]).view(np.int64)[: len(b) + 1]) if len(b) else []
        start, total = 0, 0
        for i, n in enumerate(sizes):
            if total and total + n > most_chars:
                yield b.slice(start, i - start)
                start, total = i, 0
            total += int(n)
        if len(b) > start:
            yield b.slice(start)


def encode_column(df: DataFrame, model_path: str, id_col: str = "doc_id", text_col: str = "text", keep: tuple[str, ...] = (), with_ids: bool = True, digests: bool = True) -> DataFrame:
    """One row per row of df: id_col, the columns in keep, then n_tokens, ids, ids_sha256, decoded_sha256, round_trip, from_library.

    ids ends with the end id. round_trip: the decoded text equals the text. Columns of df that have such names and
    aren't asked for are not read, so they can't clash.
    """
    schema = [f"`{id_col}` {df.schema[id_col].dataType.simpleString()}", *(f"`{c}` {df.schema[c].dataType.simpleString()}" for c in keep)]
    made = ["n_tokens long", *["ids array<int>"] * with_ids, *["ids_sha256 string", "decoded_sha256 string"] * digests, "round_trip boolean", "from_library boolean"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker_begins("piece_codec", vocabulary.cache_clear)
        voc = vocabulary(model_path)
        end = str(voc.end_id)
        for b in _batches(batches, 2_000_000):
            texts = b.column(1).to_pylist()
            found = encode_texts(voc, texts, digests)
            own = [[voc.library.encode(t)] if parts is None else [voc.ids[i] for i in parts] for t, parts in zip(texts, found, strict=True)]
            rows = [[*chain.from_iterable(parts), voc.end_id] for parts in own]
            decoded = voc.library.decode(rows)
            out = [b.column(0), *b.columns[2:], pa.array(map(len, rows), pa.int64())]
            if with_ids:
                out.append(pa.array(rows, pa.list_(pa.int32())))
            if digests:
                told = [map(str, x[0]) if parts is None else [voc.said[i] for i in parts if voc.ids[i]] for parts, x in zip(found, own, strict=True)]
                sha = [hashlib.sha256(" ".join([*x, end]).encode()).hexdigest() for x in told]
                out += [pa.array(sha), pa.array([hashlib.sha256(d.encode()).hexdigest() for d in decoded])]
            out += [pa.array([d == (t or "") for d, t in zip(decoded, texts, strict=True)]), pa.array([parts is None for parts in found])]
            yield pa.RecordBatch.from_arrays(out, names=names)

    names = [id_col, *keep, *(m.split()[0] for m in made)]
    small_batches(df.sparkSession)
    return df.select(id_col, F.col(text_col).cast("string").alias(text_col), *keep).mapInArrow(run, ", ".join([*schema, *made]))


def decode_ids(voc: MergeVocabulary, ids: list[int]) -> str:
    """Text of ids by the vocabulary's own pieces: bytes are joined, the first space of the text is the encoder's own."""
    out: list[bytes] = []
    for i in ids:
        if voc.library.is_control(i):
            continue
        if voc.library.is_byte(i):
            out.append(bytes([voc.bytes.index(i)]))
        else:
            out.append(voc.library.id_to_piece(i).replace(MARK, " ").encode())
    text = b"".join(out).decode("utf-8", "replace")
    return text.removeprefix(" ")
