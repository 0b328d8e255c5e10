"""The queries of this folder's operators, each over its whole tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import line_dedup, mixing, nn_descent, piece_codec, ppm, prefix_forest, sharding, simhash, url_rules, warc
from .common import table

Query = Callable[[SparkSession, str], DataFrame]


def piece_model() -> str:
    from kernrep import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def op1_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    return piece_codec.encode_column(table(spark, sf_dir, "documents"), piece_model(), with_ids=False)


def op2_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(table(spark, sf_dir, "documents"), width=3)
    return found.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def op3_prefix_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return prefix_forest.nearest(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 20 == 0)


#: Fixed values of op4: the mixture's share of all tokens, and weights by level (1 where none is given).
MIX_SHARE, MIX_EPOCHS, MIX_SEED = 1.0, 4, 7
MIX_WEIGHTS = {"domain": {"domain0": 4.0, "domain1": 2.0}, "lang": {"en": 2.0}, "source": {"src0": 0.5}}


def domain_of_source() -> Column:
    """The given tables have no domain: sources are dealt to four domains by their number."""
    return F.concat(F.lit("domain"), F.coalesce(F.expr("try_cast(regexp_extract(source, '[0-9]+', 0) AS int)"), F.lit(0)) % 4)


def mix_levels() -> list:
    return [("domain", domain_of_source()), ("lang", F.col("lang")), ("source", F.col("source"))]


def op4_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    mixed = mixing.choose(docs, mix_levels(), MIX_WEIGHTS, MIX_SHARE, MIX_EPOCHS, MIX_SEED)
    return mixed.where("copies > 0").select(F.col("__id").alias("doc_id"), "domain", "lang", "source", F.col("__tokens").alias("tokens"), "copies")


def op5_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = warc.round_trip(table(spark, sf_dir, "pages"))
    return found.select(F.col("id").alias("page_id"), "payload_bytes", "payload_digest", "record_type", "refers_to")


def op6_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    gone = line_dedup.removed_by_document(table(spark, sf_dir, "documents"))
    return gone.select(F.col("id").alias("doc_id"), F.size("removed").cast("long").alias("n_removed"), F.array_join(F.col("removed").cast("array<string>"), " ").alias("removed_lines"))


def op7_nn_descent(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nn_descent.near_duplicates(table(spark, sf_dir, "embeddings"))[0]


#: Fixed value of op8: most bytes of text in a shard.
SHARD_BYTES = 1 << 20


def op8_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = sharding.shards(table(spark, sf_dir, "documents"), SHARD_BYTES)
    return found.select(F.col("__id").alias("doc_id"), "bytes", F.col("depth").cast("long").alias("depth"), "shard")


def op9_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    held_out = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 4 == 2, F.lit(False))
    trees = ppm.learn(docs.where(~held_out))
    return ppm.predict(docs, trees, keep=("doc_id", held_out.alias("held_out")))


#: Fixed values of op10: rules as (host, path, verdict).
URL_RULES = [("com", "/en/", "block"), ("example.com", "/en/7", "allow"), ("net", "/de/", "allow"), ("example.net", "/de/8", "block"), ("org", "/es/", "block")]


def op10_url_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    labels = table(spark, sf_dir, "labels").select(F.col("doc_id").alias("id"), ((F.col("quality") == 0) | (F.col("toxic") == 1)).alias("bad"))
    return url_rules.judge(table(spark, sf_dir, "pages"), labels, URL_RULES)


def queries() -> dict[str, Query]:
    return {name: f for name, f in globals().items() if name.startswith("op") and name[2:3].isdigit()}


def _level_sql(k: int, names: list[str]) -> str:
    """One level of the water filling: g{k}(names[:k], b) from n{k}(names[:k], capacity) and g{k - 1}."""
    own, up, name = ", ".join(names[:k]), ", ".join(names[: k - 1]), names[k - 1]
    part = f"PARTITION BY {up}" if up else ""
    using = f"JOIN g{k - 1} USING ({up})" if up else "CROSS JOIN g0"
    return f"""
    w{k} AS (SELECT {own}, capacity, b, w, CASE WHEN w > 0 THEN capacity / w ELSE 0.0 END AS r
             FROM (SELECT *, {_weight_sql(name)} AS w FROM n{k}) {using}),
    f{k} AS (SELECT *, sum(capacity) OVER (u ROWS UNBOUNDED PRECEDING)
                     + r * coalesce(sum(w) OVER (u ROWS BETWEEN 1 FOLLOWING AND UNBOUNDED FOLLOWING), 0) <= b AS sated
             FROM w{k} WINDOW u AS ({part} ORDER BY r, {name})),
    l{k} AS (SELECT *, coalesce(sum(capacity) FILTER (sated) OVER ({part}), 0) AS taken,
                    coalesce(sum(w) FILTER (NOT sated) OVER ({part}), 0) AS open FROM f{k}),
    g{k} AS (SELECT {own}, CASE WHEN sated THEN capacity ELSE least(capacity, w * (b - taken) / open) END AS b FROM l{k})"""


def _weight_sql(name: str) -> str:
    whens = "".join(f" WHEN {name} = '{k}' THEN {v}" for k, v in sorted(MIX_WEIGHTS.get(name, {}).items()))
    return f"(CASE{whens} ELSE 1.0 END)::DOUBLE" if whens else "1.0::DOUBLE"


def _mixing_sql() -> str:
    names = ["domain", "lang", "source"]
    key = ", ".join(names)
    return f"""
    WITH d AS (SELECT doc_id, hash(text) AS row, coalesce(len(regexp_extract_all(text, '[^ \\t\\n\\x0B\\f\\r]+')), 0) AS tokens,
                      'domain' || (coalesce(try_cast(regexp_extract(source, '[0-9]+') AS INT), 0) % 4) AS domain,
                      coalesce(lang, 'null') AS lang, coalesce(source, 'null') AS source FROM documents),
    n3 AS (SELECT {key}, sum(tokens)::DOUBLE AS tokens, sum(tokens)::DOUBLE * {MIX_EPOCHS} AS capacity FROM d GROUP BY ALL),
    n2 AS (SELECT domain, lang, sum(capacity) AS capacity FROM n3 GROUP BY ALL),
    n1 AS (SELECT domain, sum(capacity) AS capacity FROM n2 GROUP BY ALL),
    g0 AS (SELECT least((SELECT sum(tokens) FROM n3) * {MIX_SHARE}, (SELECT sum(capacity) FROM n1)) AS b),
    {_level_sql(1, names)}, {_level_sql(2, names)}, {_level_sql(3, names)},
    plan AS (SELECT {key}, CASE WHEN tokens > 0 THEN floor(b / tokens + 1e-9) ELSE 0 END AS whole, b, tokens AS leaf FROM g3 JOIN n3 USING ({key})),
    o AS (SELECT d.*, whole::BIGINT AS whole, round(b - whole * leaf) AS rest,
                 md5('{MIX_SEED}:' || whole::BIGINT || ':' || coalesce(doc_id::VARCHAR, 'null')) AS place FROM d JOIN plan USING ({key})),
    s AS (SELECT *, coalesce(sum(tokens) OVER (PARTITION BY {key} ORDER BY place, row ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before FROM o)
    SELECT doc_id, {key}, tokens, copies FROM
      (SELECT *, whole + (rest - before >= greatest(1, tokens / 2) OR before + tokens <= rest)::BIGINT AS copies FROM s) WHERE copies > 0"""


WARC_SQL = """
WITH d AS (SELECT page_id, coalesce(html, '') AS p FROM pages),
s AS (SELECT page_id, octet_length(encode(p))::BIGINT AS n, sha1(p) AS h, max(page_id) OVER (PARTITION BY p) AS top FROM d)
SELECT page_id, n AS payload_bytes,
       list_aggregate([list_aggregate(['ABCDEFGHIJKLMNOPQRSTUVWXYZ234567'[1 + ((('0x' || h[5 * g + 1:5 * g + 5])::INT >> (15 - 5 * k)) & 31)]
                       for k in [0, 1, 2, 3]], 'string_agg', '') for g in [0, 1, 2, 3, 4, 5, 6, 7]], 'string_agg', '') AS payload_digest,
       CASE WHEN page_id < top THEN 'revisit' ELSE 'response' END AS record_type, CASE WHEN page_id < top THEN top END AS refers_to FROM s"""


NEAR_VECTORS_SQL = """
WITH RECURSIVE v AS (SELECT vec_id, label, embedding::DOUBLE[] AS e FROM embeddings WHERE label IS NOT NULL),
p AS (SELECT a.vec_id AS a, b.vec_id AS b FROM v a JOIN v b ON a.label = b.label AND a.vec_id <> b.vec_id
      WHERE list_cosine_similarity(a.e, b.e) >= 0.98),
r AS (SELECT a, b FROM p UNION SELECT r.a, p.b FROM r JOIN p ON r.b = p.a),
c AS (SELECT a, min(b) AS low FROM r GROUP BY a), n AS (SELECT a, count(*) AS n FROM p GROUP BY a)
SELECT vec_id, coalesce(n.n, 0)::BIGINT AS n_links, least(vec_id, coalesce(low, vec_id)) AS component_id,
       vec_id = least(vec_id, coalesce(low, vec_id)) AS kept
FROM embeddings LEFT JOIN c ON c.a = vec_id LEFT JOIN n ON n.a = vec_id"""


def _sharding_sql() -> str:
    return f"""
    WITH d AS (SELECT doc_id, coalesce(octet_length(encode(text)), 0)::BIGINT AS bytes,
                      ('0x' || md5(coalesce(doc_id::VARCHAR, 'null'))[1:15])::BIGINT AS h FROM documents),
    e AS (SELECT *, h >> (60 - depth) AS p FROM d, (SELECT unnest(range(0, 61)) AS depth)),
    b AS (SELECT depth, p FROM e GROUP BY ALL HAVING sum(bytes) <= {SHARD_BYTES}),
    f AS (SELECT doc_id, bytes, h, min(depth) AS depth FROM e JOIN b USING (depth, p) GROUP BY ALL)
    SELECT doc_id, bytes, depth, 's-' || CASE WHEN depth = 0 THEN '' ELSE right(lpad(bin(h), 60, '0'), 60)[1:depth] END AS shard FROM f"""


def oracle_sql() -> dict[str, str]:
    return {"op5_warc": WARC_SQL, "op7_nn_descent": NEAR_VECTORS_SQL, "op4_mixing": _mixing_sql(), "op8_sharding": _sharding_sql()}
