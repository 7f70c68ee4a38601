"""The registered queries of this subpackage: thin wrappers with production parameters over whole tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chaining, dartminhash, forest, mixing, mixing_model, packing, quality_bayes, robust_rules, sharding, suffixes
from .common import table


def op3_rendezvous_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.shard_documents(table(spark, sf_dir, "documents"), n_shards=8)


def tokenizer_path() -> str:
    from snapfold import _tokenizer_assets

    return str(_tokenizer_assets.path("word_bpe_49k.json"))


def op9_vector_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(table(spark, sf_dir, "documents"), tokenizer_path())


def op10_systematic_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix_plan(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken", "source", "taken_copies")


def op5_projection_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return forest.link_vectors(table(spark, sf_dir, "embeddings"))


def op8_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffixes.dedup_digest(table(spark, sf_dir, "documents"))


def op4_dart_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dartminhash.near_duplicates(table(spark, sf_dir, "documents"))


def op7_robust_outliers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return robust_rules.judge(table(spark, sf_dir, "documents"))


def op2_hierarchical_bayes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents have no address: their source is the host, their language the path below it."""
    return quality_bayes.score_quality(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"), F.col("source"), F.col("lang"))


def op6_context_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing_model.score_texts(table(spark, sf_dir, "documents"))


def op1_collinear_chains(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chaining.fuzzy_passages(table(spark, sf_dir, "documents"))


QUERIES = {f.__name__: f for f in (op1_collinear_chains, op2_hierarchical_bayes, op3_rendezvous_sharding, op4_dart_minhash, op5_projection_forest, op6_context_mixing, op7_robust_outliers, op8_suffix_dedup, op9_vector_packing, op10_systematic_mixing)}
def _unit(*parts: str) -> str:
    text = " || ':' || ".join(parts)
    return f"((('0x' || substr(md5({text}), 1, 13))::BIGINT)::DOUBLE + 0.5) / 4503599627370496.0"


def _shard_sql(n: int, name: str) -> str:
    """The shard with the earliest arrival, and the smallest number of equal ones."""
    arrivals = ", ".join("-ln(" + _unit("coalesce(CAST(doc_id AS VARCHAR), '')", f"'{s}'") + ")" for s in range(n))
    return f"CAST(list_position([{arrivals}], list_min([{arrivals}])) - 1 AS INTEGER) AS {name}"


#: CRC-32 of the bytes of a text, one byte after the other: the table of 256 entries is worked out in the query.
_CRC = """list_reduce(list_prepend(4294967295::BIGINT, list_transform(range(0, strlen(t), 1), lambda k: CAST(('0x' || substr(h, 2 * k + 1, 2)) AS BIGINT))),
  lambda c, b: xor(c >> 8, crcs[CAST(xor(c, b) & 255 AS BIGINT) + 1]))"""

_OP3 = f"""WITH bits AS (SELECT b, list_reduce(list_prepend(b, range(0, 8)), lambda c, i: CASE WHEN c & 1 = 1 THEN xor(c >> 1, 3988292384::BIGINT) ELSE c >> 1 END) AS c FROM (SELECT unnest(range(0, 256)) AS b)), tab AS (SELECT list(c ORDER BY b) AS crcs FROM bits),
  d AS (SELECT doc_id, coalesce(text, '') AS t, lower(hex(encode(coalesce(text, '')))) AS h FROM documents),
  s AS (SELECT doc_id, CAST(strlen(t) + 1 AS BIGINT) AS size, CAST(xor({_CRC}, 4294967295) AS BIGINT) AS text_crc32, {_shard_sql(8, 'shard')}, {_shard_sql(9, 'grown_shard')}, ('0x' || substr(md5(coalesce(CAST(doc_id AS VARCHAR), '')), 14, 8))::BIGINT % {sharding.SLOT_BLOCKS} AS block FROM d, tab)
  SELECT doc_id, size, text_crc32, 'key' AS law, shard, row_number() OVER (PARTITION BY shard ORDER BY block, doc_id, text_crc32, size) - 1 AS slot, grown_shard FROM s"""

_OP10 = f"""WITH d AS (SELECT doc_id, source, CAST(coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS BIGINT) AS size FROM documents),
  w AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size, [3.0, 1.0, 2.0][(row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1]::DOUBLE AS weight FROM d GROUP BY source),
  l AS (SELECT *, 2.0 * source_size AS cap, (least(sum(source_size) OVER () * 1.5, sum(2.0 * source_size) OVER ()) - coalesce(sum(2.0 * source_size) OVER (o ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)) / sum(weight) OVER (o ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level FROM w WINDOW o AS (ORDER BY 2.0 * source_size / weight, source NULLS LAST)),
  t AS (SELECT source, source_size, (CASE WHEN cap <= level * weight OR source_size = 0 THEN cap ELSE least(cap, max(CASE WHEN cap > level * weight THEN level END) OVER () * weight) END)::DOUBLE AS target FROM l),
  r AS (SELECT d.*, row_number() OVER (PARTITION BY source ORDER BY CAST(floor(log2(size + 1.0) * {mixing.CLASSES} + 1e-9) AS INTEGER), ('0x' || substr(md5('mix:' || coalesce(CAST(doc_id AS VARCHAR), '')), 14, 8))::BIGINT % {mixing.BLOCKS}, size, doc_id) AS n FROM d),
  c AS (SELECT r.doc_id, r.source, r.size, t.source_size, t.target, CASE WHEN t.source_size > 0 THEN t.target / t.source_size ELSE 0.0 END AS each, {_unit("'mix'", "coalesce(r.source, chr(0))")} AS u, n FROM r JOIN t ON r.source IS NOT DISTINCT FROM t.source)
  SELECT doc_id, size, source_size, target, CAST(size * least(floor(each * n + u) - floor(each * (n - 1) + u), 2) AS BIGINT) AS taken, source, CAST(least(floor(each * n + u) - floor(each * (n - 1) + u), 2) AS INTEGER) AS taken_copies FROM c"""

_OP5 = """WITH RECURSIVE v AS (SELECT vec_id, embedding::DOUBLE[] AS e FROM embeddings WHERE len(embedding) > 0 AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
  links AS (SELECT a.vec_id AS a, b.vec_id AS b FROM v a JOIN v b ON a.vec_id <> b.vec_id AND len(a.e) = len(b.e) AND list_cosine_similarity(a.e, b.e) >= 0.9),
  reach(id, node) AS (SELECT vec_id, vec_id FROM embeddings UNION SELECT r.id, l.b FROM reach r JOIN links l ON r.node = l.a),
  c AS (SELECT id AS vec_id, min(node) AS component_id FROM reach GROUP BY 1), n AS (SELECT a AS vec_id, count(*) AS n FROM links GROUP BY 1)
  SELECT vec_id, coalesce(n.n, 0) AS n_links, component_id, component_id = vec_id AS kept FROM c LEFT JOIN n USING (vec_id)"""

#: All windows of 100 bytes, as 200 hex digits; those that aren't the first of their equals make runs, and what lies between runs is kept.
_OP8 = f"""WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h, CAST(strlen(coalesce(text, '')) AS BIGINT) AS n FROM documents), w AS (SELECT doc_id, s, md5(substr(h, 2 * s + 1, {2 * suffixes.LENGTH})) AS m FROM (SELECT doc_id, h, unnest(range(0, n - {suffixes.LENGTH - 1})) AS s FROM d WHERE n >= {suffixes.LENGTH})),
  l AS (SELECT doc_id, s FROM (SELECT doc_id, s, row_number() OVER (PARTITION BY m ORDER BY doc_id, s) AS k FROM w) WHERE k > 1), g AS (SELECT doc_id, s, sum(o) OVER (PARTITION BY doc_id ORDER BY s) AS g FROM (SELECT doc_id, s, CASE WHEN s > lag(s) OVER (PARTITION BY doc_id ORDER BY s) + {suffixes.LENGTH} THEN 1 ELSE 0 END AS o FROM l)),
  r AS (SELECT doc_id, min(s) AS a, max(s) + {suffixes.LENGTH} AS b FROM g GROUP BY doc_id, g), e AS (SELECT doc_id, a, b FROM r UNION ALL SELECT doc_id, n, n FROM d), p AS (SELECT doc_id, a, b, coalesce(lag(b) OVER (PARTITION BY doc_id ORDER BY a, b), 0) AS z FROM e)
  SELECT doc_id, any_value(n) AS n_bytes, CAST(sum(b - a) AS BIGINT) AS n_removed, count(*) - 1 AS n_spans, sha256(unhex(string_agg(substr(h, 2 * z + 1, 2 * (a - z)), '' ORDER BY a, b))) AS kept_sha256 FROM p JOIN d USING (doc_id) GROUP BY doc_id"""

#: The others: model fitting, signatures, tokenizing, heuristics and iteration are beyond SQL; tests hold them against brute force.
ORACLES = {"op3_rendezvous_sharding": _OP3, "op5_projection_forest": _OP5, "op8_suffix_dedup": _OP8, "op10_systematic_mixing": _OP10}
