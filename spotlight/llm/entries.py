"""Queries of this subpackage: one per operator, and the pipeline."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

import corpus_pipeline

from . import arc_to_warc, cost_packing, elias_fano_tokens, fragment_join, language_fusion, license_align, projection_neardup, skip_chain_pii, source_mix, telephony_audio
from .common import scratch
from .tokenising import vocabulary


def _read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_sorted_projection_neardup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return projection_neardup.near_duplicates(_read(spark, sf_dir, "embeddings"))


def op2_telephony_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return telephony_audio.digest(telephony_audio.through_files(_read(spark, sf_dir, "documents"), keep_pcm=False))


def telephony_pcm(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The resampled PCM of every text, stored and read back; its checksum is that of op2_telephony_media."""
    held = telephony_audio.stored_pcm(_read(spark, sf_dir, "documents"), scratch(spark, "pcm"))
    return held.select("doc_id", "codec", "rate", F.length("pcm").cast("long").alias("pcm_bytes"), F.sha2("pcm", 256).alias("pcm_sha256"))


def op3_cost_balanced_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    pieces = cost_packing.pack(_read(spark, sf_dir, "documents"), vocabulary("byte_bpe_50k.json"))
    return pieces.select("doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset")


def op4_skip_chain_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii_digest(skip_chain_pii.find(_read(spark, sf_dir, "documents")))


def pii_digest(found: DataFrame) -> DataFrame:
    """Counts and checksum of base spans, all spans, and by kind how many of them the field added."""
    kinds = lambda spans, name: [F.size(F.filter(spans, lambda s: s["kind"] == k)).cast("long").alias(f"{name}_{k}") for k in skip_chain_pii.KINDS]
    joined = skip_chain_pii.joined
    return found.select("doc_id", *kinds("base", "n"), F.sha2(joined(F.col("base")), 256).alias("base_sha256"), joined(F.concat("base", "added")).alias("spans"), *kinds("added", "added"))


def op5_fragment_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fragment_join.join(_read(spark, sf_dir, "documents"), n=4, percent=85)


def op6_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return source_mix.mix(_read(spark, sf_dir, "documents")).documents()


def op7_language_fusion(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document (page_id null) and every page (doc_id null)."""
    docs = _read(spark, sf_dir, "documents")
    model = language_fusion.fit(docs.withColumn("label", F.col("lang")))
    none = F.lit(None).cast("long")
    one = language_fusion.of_documents(docs, model).withColumn("page_id", none)
    two = language_fusion.of_pages(_read(spark, sf_dir, "pages"), model).withColumn("doc_id", none)
    cols = ["doc_id", "page_id", "language", "probability", "accepted"]
    return one.select(*cols).union(two.select(*cols))


def op8_elias_fano_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = elias_fano_tokens.through_files(_read(spark, sf_dir, "documents"), vocabulary("word_bpe_49k.json"))
    return rows.select("doc_id", "start", "n_tokens", F.crc32("ids").alias("ids_crc32"))


def op9_license_patience_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = license_align.scan(_read(spark, sf_dir, "documents"))
    text = F.transform("licenses", lambda x: F.format_string("%s:%d:%d:%.4f", x["name"], x["start"], x["end"], x["coverage"]))
    return found.select("doc_id", "n_licenses", F.array_join(text, ",").alias("licenses"))


def op10_arc_to_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = arc_to_warc.through_archives(_read(spark, sf_dir, "pages"))
    return rows.select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def queries() -> dict:
    own = [op1_sorted_projection_neardup, op2_telephony_media, op3_cost_balanced_packing, op4_skip_chain_pii, op5_fragment_jaccard_join, op6_source_mix, op7_language_fusion, op8_elias_fano_tokens, op9_license_patience_scan, op10_arc_to_warc, telephony_pcm]
    return {f.__name__: f for f in own} | {"pipeline": corpus_pipeline.run}


def oracle_sql() -> dict[str, str]:
    sql = {"op1_sorted_projection_neardup": NEAR_SQL, "op5_fragment_jaccard_join": JOIN_SQL, "op10_arc_to_warc": ARC_SQL, "pipeline": corpus_pipeline.ORACLE_SQL}
    return {k: v for k, v in sql.items() if v}


ARC_SQL = """
WITH p AS (SELECT page_id, coalesce(html, '') AS body FROM pages),
d AS (SELECT page_id, octet_length(encode(body)) AS payload_bytes, sha1(body) AS payload_digest FROM p),
g AS (SELECT payload_digest, max(page_id) AS kept FROM d WHERE payload_bytes >= 1000 GROUP BY 1)
SELECT d.page_id, CAST(d.payload_bytes AS BIGINT) AS payload_bytes, d.payload_digest,
  CASE WHEN g.kept IS NULL OR g.kept = d.page_id THEN 'response' ELSE 'revisit' END AS record_type,
  CASE WHEN g.kept IS NULL OR g.kept = d.page_id THEN NULL ELSE g.kept END AS refers_to
FROM d LEFT JOIN g ON d.payload_digest = g.payload_digest
"""

NEAR_SQL = """
WITH RECURSIVE v AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings),
u AS (SELECT vec_id, e, sqrt(list_sum(list_transform(e, lambda x: x * x))) AS n FROM v
  WHERE vec_id IS NOT NULL AND len(e) > 0 AND len(list_filter(e, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(e, lambda x: x <> 0)) > 0),
l AS (SELECT a.vec_id AS a, b.vec_id AS b FROM u a JOIN u b ON a.vec_id <> b.vec_id AND len(a.e) = len(b.e) AND list_dot_product(a.e, b.e) / (a.n * b.n) >= 0.9),
r AS (SELECT a, b FROM l UNION SELECT r.a, l.b FROM r JOIN l ON r.b = l.a),
c AS (SELECT a, min(b) AS low FROM r GROUP BY a),
k AS (SELECT a, count(*) AS n FROM l GROUP BY a)
SELECT v.vec_id, coalesce(k.n, 0) AS n_links, least(v.vec_id, coalesce(c.low, v.vec_id)) AS component_id,
  v.vec_id = least(v.vec_id, coalesce(c.low, v.vec_id)) AS kept
FROM v LEFT JOIN c ON v.vec_id = c.a LEFT JOIN k ON v.vec_id = k.a
"""

JOIN_SQL = r"""
WITH RECURSIVE w AS (SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) >= 4 THEN list_transform(range(1, len(w) - 2), lambda i: array_to_string(w[i:i + 3], ' ')) WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS g FROM w),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS shared FROM s a JOIN s b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY 1, 2),
l AS (SELECT a, b FROM p JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * shared >= 85 * (x.n + y.n - shared)),
r AS (SELECT a, b FROM l UNION SELECT r.a, l.b FROM r JOIN l ON r.b = l.a),
c AS (SELECT a, min(b) AS low FROM r GROUP BY a)
SELECT w.doc_id, coalesce(n.n, 0) AS n_shingles, least(w.doc_id, coalesce(c.low, w.doc_id)) AS component_id
FROM w LEFT JOIN n ON n.doc_id = w.doc_id LEFT JOIN c ON c.a = w.doc_id
"""
