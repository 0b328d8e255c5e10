"""The ten operators and the pipeline against brute force on small fixtures, with edge cases."""

import base64
import collections
import hashlib
import itertools
import random
import re
from fractions import Fraction

import numpy as np
import pytest
from pyspark.sql import functions as F

from kernrep.llm import line_dedup, mixing, nn_descent, piece_codec, ppm, prefix_forest, sharding, simhash, url_rules, warc
from kernrep.llm import queries as q
from kernrep.llm.common import connected_components

SF = "/root/testdata/sf0.001"
ODD = ["", None, " ", "a", "  a  b ", "▁x", "a\n\n  b\t c", "日本語テキスト 😀 ok", "<s> </s> <0x41>", "x" * 300, "aaaa " * 50, "\x00 a", "word\nWord\n", "ab " * 3000]
DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def docs(spark, texts, **more):
    rows = [(i, t, more.get("lang", "en"), f"src{i % 3}", len(t or "")) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, DOCS)


def empty(spark):
    return spark.createDataFrame([], DOCS)


def groups(n, linked):
    root = list(range(n))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in linked:
        a, b = find(a), find(b)
        root[max(a, b)] = min(a, b)
    return [find(i) for i in range(n)]


def test_components(spark):
    rng = random.Random(1)
    edges = [(rng.randrange(60), rng.randrange(60)) for _ in range(45)] + [(5, 5), (None, 3), (100, 101), *((200, x) for x in range(201, 260))]
    got = {r.node: r.root for r in connected_components(spark.createDataFrame(edges, "a long, b long")).collect()}
    real = [e for e in edges if None not in e and e[0] != e[1]]
    want = groups(300, real)
    assert got == {x: want[x] for e in real for x in e}
    chain = spark.createDataFrame([(i, i + 1) for i in range(64)], "a long, b long")
    with pytest.raises(RuntimeError):  # unfinished components are no result
        connected_components(chain, max_rounds=1)


def test_codec_equals_library(spark):
    voc = piece_codec.vocabulary(q.piece_model())
    corpus = [r.text for r in spark.read.parquet(f"{SF}/documents.parquet").select("text").collect()]
    for cached in (False, True):
        if not cached:
            voc.forget()
        parts = piece_codec.encode_texts(voc, ODD + corpus)
        assert not voc.bad
        for t, p in zip(ODD + corpus, parts):
            want = voc.library.encode(t or "")
            assert [x for i in p for x in voc.ids[i]] == want
            assert piece_codec.decode_ids(voc, want) == voc.library.decode(want)
    for t in ODD[:12]:
        assert voc.encode(t or "") == voc.library.encode(t or "")


def test_codec_query_digests(spark):
    voc = piece_codec.vocabulary(q.piece_model())
    got = piece_codec.encode_column(docs(spark, ODD).withColumn("ids", F.lit("clash")), q.piece_model()).collect()
    assert len(got) == len(ODD)
    for r in got:
        ids = [*voc.library.encode(ODD[r.doc_id] or ""), voc.end_id]
        assert (r.n_tokens, list(r.ids)) == (len(ids), ids)
        assert r.ids_sha256 == hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest()
        assert r.decoded_sha256 == hashlib.sha256(voc.library.decode(ids).encode()).hexdigest()
    assert piece_codec.encode_column(empty(spark), q.piece_model()).count() == 0


@pytest.mark.parametrize("dense", [48, 1])
def test_simhash(spark, dense):
    import xxhash

    rng = random.Random(3)
    base = [" ".join(rng.choice("abcdefghij") * 3 + str(rng.randrange(30)) for _ in range(80)) for _ in range(6)]
    texts = [*ODD, *base, *base[:2]]
    for b in base[:3]:
        for _ in range(12):
            w = b.split()
            w[rng.randrange(len(w))] = "ZZ"
            texts.append(" ".join(w))
    def plain(t):
        w = (t or "").encode().lower().split()
        s = [b" ".join(w[i : i + 3]) for i in range(max(1, len(w) - 2))] if w else []
        h = [xxhash.xxh64_intdigest(x, 42) for x in s]
        return sum(1 << i for i in range(64) if 2 * sum(x >> i & 1 for x in h) > len(h))

    fp = [plain(t) for t in texts]
    want = groups(len(texts), [(a, b) for a, b in itertools.combinations(range(len(texts)), 2) if (fp[a] ^ fp[b]).bit_count() <= 2])
    got = simhash.near_duplicates(docs(spark, texts).repartition(3), width=3, dense=dense).collect()
    assert {r.doc_id: (r.fp % 2**64, r.component_id) for r in got} == {i: (fp[i], want[i]) for i in range(len(texts))}
    assert simhash.near_duplicates(empty(spark)).count() == 0


def test_simhash_keeps_one_of_each(spark):
    """Rows that share an id or have none are decided one by one; repeated rows, clashing column names."""
    a, b, c = ("alpha beta gamma delta epsilon zeta", "one two three four five six seven", "red green blue cyan black white pink")
    rows = [(1, a, "x"), (1, b, "y"), (2, a, "z"), (None, c, "u"), (None, c, "v"), (3, c, "w"), (None, None, "n"), (4, "", "e"), (1, a, "x")]
    df = spark.createDataFrame(rows, "doc_id long, text string, fp string").withColumn("root", F.lit(0)).withColumn("component_id", F.lit("c"))
    got = simhash.one_of_each(df)
    assert got.columns == df.columns
    assert sorted((r.doc_id or 0, r.text or "") for r in got.collect()) == [(1, a), (1, b), (3, c), (4, "")]
    found = simhash.near_duplicates(df, width=3).collect()
    assert len(found) == len(rows) and sum(r.doc_id is None for r in found) == 3
    assert simhash.one_of_each(df.limit(0)).count() == 0


def nearest_by_force(rows, asks, k):
    """{(query id, place): [(vec_id, score)]} in double precision, ties to the smaller id."""
    out = {}
    for at, (i, v) in enumerate(rows):
        if asks(i):
            near = sorted((-float(np.dot(w, v)), j) for b, (j, w) in enumerate(rows) if b != at and len(w) == len(v))[:k]
            out[i, at] = [(j, -s) for s, j in near]
    return out


def test_prefix_forest(spark):
    rng = np.random.default_rng(5)
    x = rng.standard_normal((900, 16)).round(3) * rng.uniform(0.2, 3, (900, 1)).round(2)  # lengths differ, so inner product isn't angle
    x[300:420] = x[7]  # a third of a block of equal rows
    x[500:620] = x[8] + 0.001 * rng.standard_normal((120, 16))  # a dense cluster
    rows = [(i, [float(v) for v in r]) for i, r in enumerate(x)] + [(20, [float(v) for v in x[20]]), (40, [1.0, 2.0]), (60, [2.0, 1.0]), (2000, [3.0])]
    odd = [(1000, None), (1050, [0.0] * 16), (1100, [float("nan")] * 16), (1150, [None] * 16), (1200, [])]
    df = spark.createDataFrame(rows + odd, "vec_id long, embedding array<double>").withColumn("pid", F.lit("clash")).withColumn("row", F.lit(0))
    out, report = prefix_forest.search(df.repartition(5), F.col("vec_id") % 20 == 0)
    got = collections.defaultdict(list)
    for r in out.collect():
        got[r.query_id].append((r["rank"], r.vec_id, r.score))
    want = collections.defaultdict(list)
    for (i, _), near in nearest_by_force([(i, np.array(v)) for i, v in rows], lambda i: i % 20 == 0, 20).items():
        want[i] += [(n + 1, j, s) for n, (j, s) in enumerate(near)]
    # rows of equal vectors, and their ties to smaller ids, come out whole
    found = sum(len(set(j for _, j, _ in want[i]) & set(j for _, j, _ in got[i])) for i in want)
    assert found >= 0.92 * sum(len({j for _, j, _ in w}) for w in want.values()) and report["trees"] == 128
    assert {i: sorted(n for n, _, _ in g) for i, g in got.items() if g} == {i: sorted(n for n, _, _ in w) for i, w in want.items() if w}
    exact = {i: dict((j, s) for _, j, s in w) for i, w in want.items()}
    assert all(s == pytest.approx(exact[i][j], abs=1e-9) for i, g in got.items() for _, j, s in g if j in exact[i])
    for i in (300, 320, 400):  # the query's row itself isn't found, its copies are
        assert sorted(got[i])[:3] == [(1, 7, pytest.approx(x[7] @ x[7])), (2, 300 if i != 300 else 301, pytest.approx(x[7] @ x[7])), (3, 301 if i != 300 else 302, pytest.approx(x[7] @ x[7]))] or x[7] @ x[7] < max(x @ x[7])
    assert prefix_forest.nearest(df.limit(0), F.lit(True)).count() == 0
    assert prefix_forest.nearest(df, F.lit(False)).count() == 0


def test_prefix_forest_goes_through_its_trees(spark):
    """A small table is searched by prefixes too: few trees and narrow windows look at few rows, and too low a recall is an error."""
    rng = np.random.default_rng(7)
    base = rng.standard_normal((50, 24))
    x = np.repeat(base, 10, axis=0) + 0.05 * rng.standard_normal((500, 24))  # fifty clusters
    df = spark.createDataFrame([(i, [float(v) for v in r]) for i, r in enumerate(x)], "vec_id long, embedding array<double>")
    out, report = prefix_forest.search(df, F.col("vec_id") % 10 == 0, k=9, trees=8, window=24, least_recall=0.9)
    assert report["looked_at"] < 350 and report["recall"] >= 0.9 and out.count() == 450
    got = collections.defaultdict(set)
    for r in out.collect():
        got[r.query_id].add(r.vec_id)
    assert np.mean([len(got[i] & set(range(i + 1, i + 10))) / 9 for i in got]) >= 0.9
    with pytest.raises(RuntimeError):
        prefix_forest.search(df, F.col("vec_id") % 10 == 0, k=9, trees=1, window=2, tries=1)


def test_prefixes_are_the_longest(spark):
    """Windows and shared symbols against a plain look at all strings."""
    rng = np.random.default_rng(9)
    x = rng.standard_normal((300, 8))
    points = spark.createDataFrame([(i, [float(v) for v in r], i % 10 == 0) for i, r in enumerate(x)], "pid long, vec array<double>, asks boolean")
    entries = prefix_forest.planted(points, 300, float(np.linalg.norm(x, axis=1).max()), range(2), 1).coalesce(1).cache()
    index = collections.defaultdict(list)
    for r in entries.where("NOT asks").collect():
        index[r.tree].append((r.word, r.pid))
    asked = {(r.tree, r.pid): r.word for r in entries.where("asks").collect()}
    n, bits = prefix_forest.string_length(300, 8), int(np.log2(2 * prefix_forest.axes(8)))
    shared = lambda a, b: next((s for s in range(n) if (a ^ b) >> (n - s - 1) * bits), n)
    depth = collections.defaultdict(list)
    for (tree, q), word in asked.items():
        depth[q] += sorted((shared(word, w) for w, _ in index[tree]), reverse=True)[:1]
    old, prefix_forest.RUN_ROWS = prefix_forest.RUN_ROWS, 64
    for r in prefix_forest.around(entries, 300, 12).collect():
        words_of = [dict((p, w) for w, p in index[t]) for t in (0, 1)]
        assert len(r.pids) <= 12 and all(s in {shared(asked[t, r.q], words_of[t][p]) for t in (0, 1)} for p, s in zip(r.pids, r.prefix))
        assert max(r.prefix) in depth[r.q]
    prefix_forest.RUN_ROWS = old


def test_mixing_budgets(spark):
    leaves = spark.createDataFrame([("a", "x", 100), ("a", "y", 10), ("b", "x", 50), ("c", "z", 1000)], "d string, s string, tokens long")
    got = {(r.d, r.s): r.budget for r in mixing.budgets(leaves, ["d", "s"], 300.0, {"d": {"a": 2.0}}, 1).collect()}
    # 300 by 2:1:1 is 150, 75, 75; a can take 110 and b 50, so c gets the other 140; within a, y's shortage goes to x first
    assert got == {("a", "x"): 100, ("a", "y"): 10, ("b", "x"): 50, ("c", "z"): 140}
    got = {(r.d, r.s): r.budget for r in mixing.budgets(leaves, ["d", "s"], 100.0, {"d": {"a": 2.0, "b": 0.0}}, 1).collect()}
    assert got[("b", "x")] == 0 and got[("a", "y")] == 10 and got[("a", "x")] == pytest.approx(2 / 3 * 100 - 10)


def test_mixing_copies(spark):
    texts = ["w " * n for n in range(1, 60)] + [None, "", "one"]
    df = docs(spark, texts).withColumn("lang", F.when(F.col("doc_id") % 2 == 0, "en"))
    levels = [("lang", F.col("lang")), ("source", F.col("source"))]
    got = mixing.choose(df, levels, {"source": {"src0": 5.0}}, share=1.5, epochs=3).collect()
    assert len(got) == len(texts) and {r.lang for r in got} == {"en", "null"} and max(r.copies for r in got) <= 3
    total, taken = sum(r["__tokens"] for r in got), sum(r["__tokens"] * r.copies for r in got)
    assert abs(taken - 1.5 * total) <= 6 * 60
    by = collections.defaultdict(set)
    for r in got:
        by[r.lang, r.source].add(r.copies)
    assert all(max(c) - min(c) <= 1 for c in by.values())  # whole epochs, then a prefix of one more
    assert mixing.choose(empty(spark), levels, {}).count() == 0


def test_mixing_hot_leaf_is_not_one_task(spark, monkeypatch):
    """Documents meet their leaf's plan by broadcast or, if there are many leaves, by leaf and salt; both give the same rows."""
    df = docs(spark, [f"w{i} " * (i % 9) for i in range(300)] + ["same"] * 20).withColumn("lang", F.when(F.col("doc_id") % 50 == 0, "en"))
    levels = [("lang", F.col("lang")), ("source", F.col("source"))]

    def rows():
        return sorted(mixing.choose(df, levels, {"source": {"src0": 3.0}}, share=0.6, epochs=2).collect(), key=repr)

    small = rows()
    monkeypatch.setattr(mixing, "BROADCAST_LEAVES", 0)
    monkeypatch.setattr(mixing, "SALTS", 5)
    assert rows() == small and len(small) == 320
    leaf = df.select(F.col("doc_id").alias("__id"), "source")
    joined = mixing._with_plan(leaf, leaf.select("source").distinct(), ["source"])
    assert joined.count() == 320 and "__salt" in joined._jdf.queryExecution().optimizedPlan().toString()


def test_mixing_prefix(spark):
    """One leaf against a plain walk over the seeded order: ids that repeat, null ids, the document in which the prefix ends; other columns."""
    rows = [(None if i % 7 == 0 else 5 if i % 2 else i, "w " * (i % 11) + f"x{i}", 3) for i in range(200)] + [(5, "same text", 3)] * 4 + [(300, None, 3), (301, "v " * 5000, 3)]
    df = spark.createDataFrame(rows, "doc_id long, text string, copies int").withColumn("place", F.lit("clash"))
    got = mixing.choose(df, [("all", F.lit("a"))], {}, share=0.4, epochs=1, seed=3).collect()
    total = sum(len((t or "").split()) for _, t, _ in rows)
    left, cuts = round(0.4 * total), []
    for r in sorted(got, key=lambda r: (r.place, r["__row"])):
        assert r.place == hashlib.md5(f"3:0:{'null' if r['__id'] is None else r['__id']}".encode()).hexdigest() and r.epoch == 0
        n = r["__tokens"]
        assert r.copies == int(n <= left and left > 0 or left >= max(1, n / 2))
        if 0 < left < n:
            cuts.append((r.cut, left))
        else:
            assert r.cut is None
        left = max(0, left - n)
    assert len(got) == len(rows) and all(a == b for a, b in cuts) and len(cuts) <= 1
    kept = mixing.taken(df, spark.createDataFrame(got)).collect()
    assert kept and sorted(str(r.doc_id) for r in kept) == sorted(str(r["__id"]) for r in got if r.copies)
    twice = spark.createDataFrame([(1, "t", "x"), (1, "t", "y"), (1, "t", "z"), (1, "u", "w"), (None, None, "n")], "doc_id long, text string, q string")
    some = mixing.choose(twice, [("all", F.lit("a"))], {}, share=0.5, epochs=1)
    assert mixing.taken(twice, some).count() == some.where("copies > 0").count() == 2


def test_warc_round_trip(spark, tmp_path):
    big = "é" * 5000
    rows = [(1, "http://a/", "x"), (2, "http://b/\r\nX: 1", "x"), (3, None, None), (4, "u", big), (5, "u", ""), (6, "u", big), (None, "u", "alone"), (7, "u", "y\r\n\r\nWARC/1.1"), (7, "u", "y\r\n\r\nWARC/1.1")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("data", F.lit(1))
    got = warc.round_trip(df, chunk_bytes=999, path=str(tmp_path / "t")).collect()
    sha = lambda t: base64.b32encode(hashlib.sha1((t or "").encode()).digest()).decode()
    want = sorted((p or 0, len((h or "").encode()), sha(h)) for p, _, h in rows)
    assert sorted((r.id or 0, r.payload_bytes, r.payload_digest) for r in got) == want
    assert all(r.payload_digest == r.declared for r in got)
    assert {r.id: r.refers_to for r in got} == {1: 2, 2: None, 3: 5, 4: 6, 5: None, 6: None, None: None, 7: None}
    assert {r.record_type for r in got if r.refers_to} == {"revisit"}
    files = warc.export_files(spark, str(tmp_path / "t"), f"file://{tmp_path}/files").collect()
    raw = b"".join(open(f.file, "rb").read() for f in files)
    assert sum(f.bytes for f in files) == len(raw) and raw.count(b"WARC-Type: response\r\n") == 6 and raw.count(b"continuation") == 10
    assert warc.round_trip(df.limit(0), path=str(tmp_path / "e")).count() == 0


def test_warc_repeated_oversized_rows(spark, tmp_path):
    """Rows that repeat id and a payload of several chunks are records of their own, and so are repeated revisits."""
    a, b = "".join(map(str, range(900))), "".join(map(str, range(2000, 2500)))
    rows = [(7, "u", a), (7, "u", a), (7, "v", a), (None, "u", b), (None, "u", b), (3, "w", a), (3, "w", a), (9, None, "x"), (9, None, "x")]
    got = warc.round_trip(spark.createDataFrame(rows, "page_id long, url string, html string").repartition(3), chunk_bytes=300, path=str(tmp_path / "t")).collect()
    sha = lambda t: base64.b32encode(hashlib.sha1(t.encode()).digest()).decode()
    assert sorted((r.id or 0, r.payload_bytes, r.payload_digest) for r in got) == sorted((p or 0, len(h), sha(h)) for p, _, h in rows)
    assert all(r.payload_digest == r.declared for r in got) and len({r.record_id for r in got}) == len(rows)
    assert sorted((r.id, r.refers_to) for r in got if r.record_type == "revisit") == [(3, 7), (3, 7)]
    assert f"urn:record:7:{sha(a)}" in {r.record_id for r in got}
    files = warc.export_files(spark, str(tmp_path / "t"), f"file://{tmp_path}/files").collect()
    raw = b"".join(open(f.file, "rb").read() for f in files)
    # segments of a record follow one another
    numbers = [int(n) for n in re.findall(rb"WARC-Segment-Number: (\d+)", raw)]
    assert all(n == 1 or n == m + 1 for m, n in zip([0, *numbers], numbers))


def test_warc_least_bytes(spark, tmp_path):
    df = spark.createDataFrame([(1, "u", "x"), (2, "u", "x"), (3, "u", "long" * 9), (4, "u", "long" * 9)], "page_id long, url string, html string")
    got = {r.id: r.record_type for r in warc.round_trip(df, least_bytes=10, path=str(tmp_path / "t")).collect()}
    assert got == {1: "response", 2: "response", 3: "revisit", 4: "response"}


def test_line_dedup(spark):
    rng = random.Random(2)
    vocab = [f"w{i}" for i in range(60)]
    lines = [" ".join(rng.sample(vocab, rng.randrange(1, 14))) for _ in range(150)]
    for _ in range(150):
        w = rng.choice(lines).split()
        w[rng.randrange(len(w))] = rng.choice(vocab)
        lines.append(" ".join(w))
    rng.shuffle(lines)
    texts = ["\n".join(lines[i : i + 3]) for i in range(0, 300, 3)] + ["", None, "\n\n", " \n", "w1 w1 w2\nw2 w1"]
    every = [(i, k, frozenset(s.split())) for i, t in enumerate(texts) for k, s in enumerate((t or "").split("\n")) if s.split()]
    want = {(a, i) for n, (a, i, s) in enumerate(every) if any(5 * len(s & u) >= 4 * len(s | u) for _, _, u in every[:n])}
    df = docs(spark, texts)
    assert {(r.id, r.line) for r in line_dedup.repeated_lines(df.repartition(3)).collect()} == want
    out = {r.doc_id: r.text for r in line_dedup.without_repeated_lines(df.withColumn("row", F.lit(1))).collect()}
    for i, t in enumerate(texts):
        assert out[i] == (None if t is None else "\n".join(s for k, s in enumerate(t.split("\n")) if (i, k) not in want))
    assert line_dedup.without_repeated_lines(empty(spark)).count() == 0
    # with signatures of three bits, different sets share them all over
    shared = line_dedup._repeated(df.repartition(3), "doc_id", "text", "0.8", sid_bits=3).distinct().collect()
    assert {(r.id, r.line) for r in shared} == want


def test_line_dedup_rounds(spark):
    """Each posting stands in the list of its round only, with its place, so that a round reads no posting of another."""
    rows = [(i, "\n".join(" ".join(f"w{(7 * i + 13 * k + j) % 90}" for j in range(12 + k)) for k in range(4))) for i in range(40)]
    docs = line_dedup._row_key(spark.createDataFrame(rows, "doc_id long, text string"), "doc_id", "text")
    got = line_dedup.indexed_lines(docs, line_dedup.count_sketch(docs.select("text")), Fraction("0.8")).where("times IS NOT NULL").collect()
    lists = [[r[f"prefix{k}"] for r in got] for k in range(line_dedup.ROUNDS)]
    assert all(lists[k] and {(t >> 7 & (1 << 57) - 1) % line_dedup.ROUNDS for p in lists[k] for t in p} == {k} for k in range(line_dedup.ROUNDS))
    for i, r in enumerate(got):
        # no word is rare here, so the places are those of the whole prefix
        assert sorted(t & 127 for p in lists for t in p[i]) == list(range(r.n - -(-r.n * 4 // 5) + 1))


def test_line_dedup_tells_words_apart(spark):
    """Words on which hashes by polynomials agree in any base; nulls, rows that repeat, hot and very long texts."""
    bits = [bin(i).count("1") & 1 for i in range(1024)]
    a, b = "".join("ab"[x] for x in bits), "".join("ba"[x] for x in bits)
    hot = "the same line everywhere"
    long = "\n".join(f"line number {i % 40000} of {i % 40000 * 7}" for i in range(60000))
    rows = [(1, a, 0), (2, b, 0), (3, a, 0), (None, f"{hot}\nq", 0), (4, None, 0), (9, long, 0), (9, long, 0), *((i, f"{hot}\nown{i} word{i}", 0) for i in range(100, 1400))]
    df = spark.createDataFrame(rows, "doc_id long, text string, line int").withColumn("removed", F.lit("clash"))
    out = line_dedup.without_repeated_lines(df)
    assert out.columns == df.columns
    got = collections.defaultdict(list)
    for r in out.collect():
        got[r.doc_id].append(r.text)
    assert got[1] == [a] and got[2] == [b] and got[3] == [""] and got[4] == [None] and got[None] == ["q"]
    assert got[100] == [f"{hot}\nown100 word100"] and all(got[i] == [f"own{i} word{i}"] for i in range(101, 1400))
    seen, want = set(), []
    for s in long.split("\n"):
        if s not in seen:
            want.append(s)
        seen.add(s)
    assert got[9] == ["\n".join(want)] * 2


def test_nn_descent(spark):
    rng = np.random.default_rng(4)
    x = rng.standard_normal((300, 12))
    x[100:160] = x[0] + 0.02 * rng.standard_normal((60, 12))  # a crowd
    x[200:203] = x[5]
    x[210:240] = x[10:40] + 0.05 * rng.standard_normal((30, 12))
    label = [None if i % 29 == 0 else 0 if 100 <= i < 160 else i % 2 for i in range(300)]
    rows = [(i, [float(v) for v in r], lab) for i, (r, lab) in enumerate(zip(x, label))] + [(400, None, 1), (401, [0.0] * 12, 1), (402, [float("inf")] * 12, 1)]
    n = x / np.linalg.norm(x, axis=1, keepdims=True)
    cos = n @ n.T
    linked = [(a, b) for a, b in itertools.combinations(range(300), 2) if label[a] is not None and label[a] == label[b] and cos[a, b] >= 0.98]
    want = groups(300, linked)
    count = collections.Counter(v for e in linked for v in e)
    got, report = nn_descent.near_duplicates(spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int"), audit=60)
    assert {r.vec_id: (r.n_links, r.component_id, r.kept) for r in got.collect()} == {i: (count[i], want[i], want[i] == i) for i in range(300)} | {i: (0, i, True) for i in (400, 401, 402)}
    assert report["found"] == report["true"] and report["saturated"] >= 40
    assert nn_descent.near_duplicates(spark.createDataFrame([], "vec_id long, embedding array<double>, label int"))[0].count() == 0


@pytest.mark.parametrize("tries", [1, 2])
def test_nn_descent_with_failed_audits(spark, tries):
    """Isolated pairs that a narrow search misses: no link is lost when the last audit fails."""
    x = np.repeat(np.random.default_rng(6).standard_normal((150, 12)), 2, axis=0)
    x[1::2] *= 1 + 0.05 * np.random.default_rng(7).standard_normal((150, 12))
    df = spark.createDataFrame([(i, [float(v) for v in r], 1) for i, r in enumerate(x)], "vec_id long, embedding array<double>, label int")
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    near = u @ u.T >= 0.98
    out, report = nn_descent.near_duplicates(df, k=4, orders=1, window=1, rounds=1, audit=100, least_recall=1.1, tries=tries)
    assert {r.vec_id: r.n_links for r in out.collect()} == dict(enumerate(near.sum(1) - 1)) and near.sum() >= 2 * 300 - 20
    assert report["all_pairs"]


def test_nn_descent_odd_tables(spark):
    """Labels of text, exact repeated rows, columns of clashing names, chains of links, crowds of which one point is many rows."""
    rng = np.random.default_rng(12)
    angle = np.radians(9.0) * np.arange(40)  # each links with its neighbours only
    chain = [[float(np.cos(t)), float(np.sin(t)), 0.0] for t in angle]
    crowd = [[float(v) for v in np.array([0, 0, 5.0]) + 0.01 * rng.standard_normal(3)] for _ in range(80)]
    rows = [(i, v, "x,1") for i, v in enumerate(chain)] + [(100 + i, v, "y") for i, v in enumerate(crowd)] + [(100, crowd[0], "y")] * 30 + [(7, None, None), (8, [1.0], "y"), (None, crowd[1], "y"), (None, None, "y")]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label string").withColumn("pid", F.lit("clash")).withColumn("key", F.lit(0))
    out, report = nn_descent.near_duplicates(df.repartition(3), k=4)
    usable = [(i, np.array(v), lab) for i, v, lab in rows if v is not None and lab is not None]
    alike = lambda p, q: p[2] == q[2] and len(p[1]) == len(q[1]) and nn_descent.cosine(p[1], q[1]) >= 0.98
    linked = [(a, b) for a, b in itertools.combinations(range(len(usable)), 2) if alike(usable[a], usable[b])]
    count, root = collections.Counter(v for e in linked for v in e), groups(len(usable), linked)
    low = {}
    for r, (i, _, _) in zip(root, usable):
        low[r] = min(low.get(r, 10**9), 10**9 if i is None else i)
    want = [(i, count[n], low[root[n]]) for n, (i, _, _) in enumerate(usable)] + [(7, 0, 7), (None, 0, None)]
    assert sorted(map(str, want)) == sorted(str((r.vec_id, r.n_links, r.component_id)) for r in out.collect())
    assert report["saturated"] >= 80 and report["true"] == report["found"] and "all_pairs" not in report


def test_sharding(spark):
    texts = ["x" * (i % 50) for i in range(400)] + [None, "y" * 5000]
    df = docs(spark, texts).unionAll(spark.createDataFrame([(777, f"z{i % 7}" * 20, "en", "s", 0) for i in range(100)], DOCS))
    got = sharding.shards(df, 900).collect()
    assert len(got) == 502
    size, depth = collections.Counter(), {}
    for r in got:
        size[r.shard] += r.bytes
        depth[r.shard] = r.depth
    over = [s for s, b in size.items() if b > 900]
    assert len(over) == 1 and size[over[0]] == 5000  # one row alone
    h = lambda i: int(hashlib.md5(str(i).encode()).hexdigest()[:15], 16)
    total = collections.Counter()
    for r in got:
        for d in range(61):
            total[d, h(r["__id"]) >> (60 - d)] += r.bytes
    for r in got:
        first = next((d for d in range(61) if total[d, h(r["__id"]) >> (60 - d)] <= 900), 60)
        assert r.depth == first and r.prefix == f"{h(r['__id']):060b}"[:first]
    assert sharding.shards(empty(spark), 10).count() == 0


def test_sharding_pages_of_a_hot_key(spark):
    """Rows of one key fill their pages; null keys are a key like others; columns of clashing names."""
    key = spark.range(20000).select(F.when(F.col("id") < 15000, 7).cast("long").alias("doc_id"), F.rpad(F.col("id").cast("string"), 90, "x").alias("text"), F.lit(1).alias("bytes"), F.lit(2).alias("page"))
    one = sharding.shards(key.where("doc_id = 7").unionAll(key.where("doc_id IS NULL").withColumn("doc_id", F.lit(7).cast("long"))), 1 << 20).groupBy("shard").agg(F.sum("bytes").alias("b")).collect()
    assert len(one) == 2 and max(r.b for r in one) <= 1 << 20 and sum(r.b for r in one) == 20000 * 90
    two = sharding.shards(key, 100_000).groupBy("depth", "prefix", "shard").agg(F.sum("bytes").alias("b")).collect()
    assert sum(r.b for r in two) == 20000 * 90 and max(r.b for r in two) <= 100_000 and {r.depth for r in two} == {60} and len(two) <= 20
    spread = sharding.shards(key, 2000).groupBy("shard").agg(F.sum("bytes").alias("b")).collect()  # several groups a key
    assert max(r.b for r in spread) <= 2000 and sum(r.b for r in spread) == 20000 * 90 and len(spread) <= 1.2 * 20000 * 90 / 2000


def test_context_trees_are_exact():
    """Code lengths from the unrolled tables equal those of a plain recursive model."""
    rng = random.Random(6)
    fit = {k: ["".join(rng.choice(s) for _ in range(400)).encode() for _ in range(3)] for k, s in (("x", "abca "), ("y", "bcdd é"))}
    t = ppm.ContextTrees(fit)
    counts = {}
    for lang, parts in fit.items():
        d = b"\n".join(parts)
        counts[lang] = {k: collections.defaultdict(collections.Counter) for k in range(4)}
        for k in range(4):
            for i in range(k, len(d)):
                counts[lang][k][d[i - k : i]][d[i]] += 1

    def cost(lang, ctx, s):
        n = counts[lang][len(ctx)].get(ctx, collections.Counter())
        live = n.total() >= (2 if ctx else 1)
        if live and s in n:
            return np.log2((n.total() + len(n)) / n[s])
        return (np.log2((n.total() + len(n)) / len(n)) if live else 0) + (cost(lang, ctx[1:], s) if ctx else 8.0)

    texts = [b"abcabc zz", "dé\n\x00".encode(), b"", b"q", b"abca bcdd " * 50]
    for block in (1 << 20, 7):  # texts longer than a block go in parts
        ppm.BLOCK = block
        for text, row in zip(texts, t.bits(texts)):
            for lang, bits in zip(t.languages, row):
                want = sum(cost(lang, text[max(0, i - 3) : i], s) for i, s in enumerate(text))
                assert bits == pytest.approx(want, abs=1e-3)
    ppm.BLOCK = 1 << 20


def test_context_trees_of_many_languages():
    """Memory follows the samples, not their alphabets."""
    import pickle

    rng = random.Random(9)
    words = {f"l{i}": ["".join(chr(97 + 30 * i + rng.randrange(26)) for _ in range(rng.randrange(2, 9))) for _ in range(2000)] for i in range(40)}
    t = ppm.ContextTrees({lang: [" ".join(rng.choices(w, k=400)).encode() for _ in range(60)] for lang, w in words.items()})
    assert len(pickle.dumps(t)) < 200e6 / 4
    got = t.bits([" ".join(rng.choices(w, k=30)).encode() for w in words.values()]).argmin(1)
    assert [t.languages[i] for i in got] == list(words)


def test_language_id(spark):
    got = q.op9_language_id(spark, SF).collect()
    lang = {r.doc_id: r.lang for r in spark.read.parquet(f"{SF}/documents.parquet").collect()}
    out = [r for r in got if r.held_out]
    assert len(got) == len(lang) and np.mean([r.lang_pred == lang[r.doc_id] for r in out]) > 0.97
    odd = ppm.predict(docs(spark, ODD), ppm.ContextTrees({"a": [b"some text"]}), keep=("doc_id",)).collect()
    assert {r.doc_id: r.lang_pred for r in odd} == {i: "a" if t and any(map(str.isalpha, t)) else "und" for i, t in enumerate(ODD)}
    none = ppm.learn(docs(spark, ODD).withColumn("lang", F.lit(None).cast("string")))
    assert {r.lang_pred for r in ppm.predict(docs(spark, ODD), none).collect()} == {"und"}
    assert ppm.predict(empty(spark), ppm.learn(empty(spark))).count() == 0
    # texts longer than the sample's bound are learnt from as well; rows that repeat, other columns
    long = docs(spark, ["der die das und " * 2000] * 3).withColumn("lang", F.lit("de")).unionAll(docs(spark, ["the and of to " * 2000] * 3))
    got = ppm.predict(long.withColumn("row", F.lit(1)).withColumn("h", F.lit("clash")), ppm.learn(long), keep=("lang", "h")).collect()
    assert len(got) == 6 and all(r.lang == r.lang_pred and r.h == "clash" for r in got)


def test_url_rules(spark):
    urls = [None, "no scheme", "http://EXAMPLE.com/en/7x?q", "https://a.b.com/en/", "http://com/en/1#f", "x://example.net/de/81", "x://y.net/de/8", "x://foo.org/es/", "x://fooorg/es/", "http://example.com?x", "://h/p"]
    df = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    none = spark.createDataFrame([], "id long, bad boolean")
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in url_rules.judge(df, none, q.URL_RULES).collect()}
    assert got == {
        0: ("", "", None, "allow"), 1: ("", "", None, "allow"), 2: ("example.com", "/en/7x", "example.com/en/7", "allow"), 3: ("a.b.com", "/en/", "com/en/", "block"),
        4: ("com", "/en/1", "com/en/", "block"), 5: ("example.net", "/de/81", "example.net/de/8", "block"), 6: ("y.net", "/de/8", "net/de/", "allow"),
        7: ("foo.org", "/es/", "org/es/", "block"), 8: ("fooorg", "/es/", None, "allow"), 9: ("example.com", "", None, "allow"), 10: ("h", "/p", None, "allow"),
    }


def test_mined_url_rules(spark):
    """FP-growth's rules and their matches against counting all item sets."""
    rng = random.Random(8)
    rows = [(i, f"http://{rng.choice(['good', 'spam'])}.site{rng.randrange(4)}.org/{rng.choice('ab')}/{rng.randrange(99)}") for i in range(300)]
    bad = {i: ("spam" in u and "/a/" in u) or rng.random() < 0.1 for i, u in rows}
    df = spark.createDataFrame(rows, "page_id long, url string")
    urls = url_rules.parsed(df, "page_id", "url")
    mined = url_rules.mine(urls, spark.createDataFrame(list(bad.items()), "id long, bad boolean"), 0.05, 0.7)
    items = {r.id: set(r.t) for r in urls.select("id", url_rules.tokens().alias("t")).collect()}
    rules = {}
    for n in range(1, 5):
        for s in itertools.combinations(sorted(set().union(*items.values())), n):
            held = [i for i, t in items.items() if t.issuperset(s)]
            hits = sum(bad[i] for i in held)
            if hits >= 0.05 * 300 and hits >= 0.7 * len(held):
                rules[s] = hits / len(held)
    want = {s for s, c in rules.items() if not any(set(o) < set(s) and d >= c for o, d in rules.items())}
    assert {tuple(r["items"]) for r in mined.collect()} == want and want
    got = {(r.host, r.path) for r in url_rules.matched(urls.select("host", "path").distinct(), mined).collect()}
    where = {r.id: (r.host, r.path) for r in urls.collect()}
    assert got == {where[i] for i, t in items.items() if any(t.issuperset(s) for s in want)}


def test_mined_url_rules_of_any_length(spark):
    """The bad label needs five tokens together; all item sets are enumerated."""
    parts = [("n", "x"), ("s", "t"), ("com", "org"), ("a", "b"), ("c", "d")]
    rows = [(i, "http://{}.{}.{}/{}/{}".format(*p)) for i, p in enumerate(list(itertools.product(*parts)) * 8)]
    bad = {i: u == "http://n.s.com/a/c" for i, u in rows}
    df = spark.createDataFrame(rows, "page_id long, url string")
    labels = spark.createDataFrame(list(bad.items()), "id long, bad boolean")
    urls = url_rules.parsed(df, "page_id", "url")
    items = {r.id: set(r.t) for r in urls.select("id", url_rules.tokens().alias("t")).collect()}
    every, rules = sorted(set().union(*items.values())), {}
    for n in range(1, max(map(len, items.values())) + 1):
        for s in itertools.combinations(every, n):
            held = [i for i, t in items.items() if t.issuperset(s)]
            hits = sum(bad[i] for i in held)
            if hits >= 0.02 * len(rows) and hits >= 0.6 * len(held):
                rules[s] = hits / len(held)
    want = {s for s, c in rules.items() if not any(set(o) < set(s) and d >= c for o, d in rules.items())}
    assert {tuple(r["items"]) for r in url_rules.mine(urls, labels, 0.02, 0.6).collect()} == want and {len(s) for s in want} == {5}
    got = {r.page_id: r.verdict for r in url_rules.judge(df, labels, [], min_support=0.02, least_pages=1).collect()}
    assert got == {i: "block" if b else "allow" for i, b in bad.items()}
    assert {r.verdict for r in url_rules.judge(df, labels, []).collect()} == {"allow"}  # eight pages are too few for a rule by default


def test_mined_url_rules_need_evidence(spark):
    """Labels that don't depend on urls give no rules; a bad host among many does. Repeated rows, clashing columns, long urls, empty tables."""
    rng = random.Random(10)
    rows = [(i, f"http://s{rng.randrange(12)}.org/{rng.choice('abc')}/{rng.randrange(30)}") for i in range(3000)]
    df = spark.createDataFrame(rows, "page_id long, url string").withColumn("bad", F.lit("clash")).withColumn("items", F.lit(0))
    label = lambda rule: spark.createDataFrame([(i, rule(u)) for i, u in rows], "id long, bad boolean")
    assert {r.verdict for r in url_rules.judge(df, label(lambda u: rng.random() < 0.6), []).collect()} == {"allow"}
    got = url_rules.judge(df.unionAll(df), label(lambda u: "//s3." in u or rng.random() < 0.1), [])
    assert got.columns == ["page_id", "host", "path", "rule", "verdict"]
    got = got.collect()
    assert len(got) == 6000 and all((r.verdict == "block") == (r.host == "s3.org") for r in got)
    long = spark.createDataFrame([(i, "http://x.org/" + "/".join(f"p{chr(97 + j)}" for j in range(60)) + "/" + "y" * 5000) for i in range(40)], "page_id long, url string")
    labels = spark.createDataFrame([(i, i < 30) for i in range(40)], "id long, bad boolean")
    assert url_rules.judge(long, labels, []).count() == 40
    assert url_rules.judge(long.limit(0), labels, []).count() == 0


def test_pipeline(spark, tmp_path):
    import corpus_pipeline as cp

    d = spark.read.parquet(f"{SF}/documents.parquet")
    for name, stage in cp.STAGES:
        out = stage(spark, d, SF)
        path = str(tmp_path / name)
        out.write.parquet(path)
        new = spark.read.parquet(path)
        if name != "sentencepiece":
            assert sorted(new.columns) == sorted(d.columns) and 0.8 * d.count() <= new.count() <= d.count()
            d = new
    assert new.count() == d.count() and new.where("NOT round_trip").count() == 0
    for _, stage in cp.STAGES:
        assert stage(spark, empty(spark), SF).count() == 0


def water(nodes, weights, budget):
    """{path: budget} of leaves {path: tokens}, level by level: shortages go to siblings by weight until none can take more."""
    if () in nodes:
        return {(): budget}
    kids = collections.defaultdict(dict)
    for path, tokens in nodes.items():
        kids[path[0]][path[1:]] = tokens
    room = {k: sum(v.values()) for k, v in kids.items()}
    got, left, open_ = dict.fromkeys(kids, 0.0), min(budget, sum(room.values())), set(kids)
    while left > 1e-9 and open_:
        share = {k: left * weights(k) / sum(map(weights, open_)) for k in open_}
        left = 0.0
        for k in list(open_):
            more = min(share[k], room[k] - got[k])
            got[k], left = got[k] + more, left + share[k] - more
            if room[k] - got[k] <= 1e-9:
                open_.discard(k)
    return {(k, *rest): b for k in kids for rest, b in water(kids[k], weights, got[k]).items()}


def test_pipeline_by_force(spark, tmp_path):
    """run() against plain versions of all five stages, with ids that repeat or are null, repeated rows, odd texts and an extra column."""
    import sentencepiece
    import xxhash

    import corpus_pipeline as cp

    rng = random.Random(14)
    base = spark.read.parquet(f"{SF}/documents.parquet").select("text", "lang").limit(70).collect()
    rows = []
    for n, r in enumerate(base):
        text = r.text[:1500]
        i = None if n % 9 == 0 else 4 if n % 7 == 0 else n
        rows.append((i, text, r.lang, f"src{n % 4}", len(text), n))
        if n % 5 == 0:
            w = text.split(" ")
            w[rng.randrange(len(w))] = "changed"
            rows.append((None if n % 2 else 500 + n, " ".join(w), r.lang, "src1", 0, n))
        if n % 8 == 0:
            rows.append(rows[-1][:5] + (900 + n,))
    rows += [(1000 + k, t, None, "src0", 0, 0) for k, t in enumerate(ODD)] + [(4, "one two three four five six", None, None, 0, 0), (4, "one two three four five six", None, None, 0, 0)]
    schema = "doc_id long, text string, lang string, source string, n_chars long, extra long"
    docs_ = spark.createDataFrame(rows, schema)
    docs_.repartition(3).write.parquet(str(tmp_path / "documents.parquet"))
    got = sorted(((r.doc_id is None, r.doc_id or 0, list(r.ids), r.lang, r.source) for r in cp.run(spark, str(tmp_path)).collect()), key=str)

    key = lambda r: (r[0] is None, r[0] or 0, np.int64(np.uint64(xxhash.xxh64_intdigest((r[1] or "").encode(), 42))))
    trees = ppm.learn(docs_)
    left = []
    for r in rows:  # 9
        if r[1] and any(map(str.isalpha, r[1])):
            left.append((r[0], r[1], trees.languages[int(trees.bits([r[1].encode()])[0].argmin())], *r[3:5]))
    lines = sorted({(*key(r), k, frozenset(s.split())) for r in left for k, s in enumerate(r[1].split("\n")) if s.split()}, key=lambda x: x[:4])  # 6
    gone = {x[:4] for n, x in enumerate(lines) if any(5 * len(x[4] & y[4]) >= 4 * len(x[4] | y[4]) for y in lines[:n])}
    left = [(r[0], "\n".join(s for k, s in enumerate(r[1].split("\n")) if (*key(r), k) not in gone), *r[2:]) for r in left]
    fp = [simhash.fingerprint(r[1].encode(), 5) for r in left]  # 2
    of = groups(len(left), [(a, b) for a, b in itertools.combinations(range(len(left)), 2) if (fp[a] ^ fp[b]).bit_count() <= 2])
    left = [min((r for r, c in zip(left, of) if c == root), key=key) for root in sorted(set(of))]
    path = lambda r: (f"domain{int(re.search('[0-9]+', r[3])[0]) % 4 if r[3] else 0}", r[2], r[3] or "null")
    size = lambda r: len(re.findall(r"[^ \t\n\x0b\f\r]+", r[1]))
    tokens = collections.Counter()  # 4
    for r in left:
        tokens[path(r)] += size(r)
    flat = {k: v for level in cp.WEIGHTS.values() for k, v in level.items()}
    budget = water(dict(tokens), lambda k: flat.get(k, 1.0), cp.SHARE * sum(tokens.values()))
    kept = []
    for leaf, total in tokens.items():
        whole = int(budget[leaf] / total + 1e-9) if total else 0
        rest = round(budget[leaf] - whole * total)
        place = lambda r: hashlib.md5(f"7:{whole}:{'null' if r[0] is None else r[0]}".encode()).hexdigest()  # noqa: B023, E731
        for r in sorted((r for r in left if path(r) == leaf), key=lambda r: (place(r), key(r)[2])):
            if whole or rest >= max(1, size(r) / 2) or rest > 0 and size(r) <= rest:
                kept.append(r)
            rest -= size(r)
    library = sentencepiece.SentencePieceProcessor(model_file=q.piece_model())  # 1
    want = sorted(((r[0] is None, r[0] or 0, [*library.encode(r[1]), library.eos_id()], r[2], r[3]) for r in kept), key=str)
    assert got == want and 40 < len(got) < len(rows) - 20
