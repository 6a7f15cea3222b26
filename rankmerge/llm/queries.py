"""The operators' queries over whole tables, and their SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import byte_bpe, fingerprints, golay_simhash, interpolation, license_scan, mixing, substring_dedup, suffix_dedup, topk_search, toxicity
from .common import read


def _fold(id_col: str = "doc_id") -> Column:
    return F.pmod(F.crc32(F.coalesce(F.col(id_col).cast("string"), F.lit("")).cast("binary")), F.lit(5))


def op1_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints.next_fingerprints(read(spark, sf_dir, "documents"))


def op2_lm_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    return interpolation.interpolated_scores(read(spark, sf_dir, "documents"))


def op3_topk_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    return topk_search.top_k(read(spark, sf_dir, "embeddings"), F.col("vec_id") % 100 == 0)


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    model = toxicity.train(toxicity.labelled_texts(docs, read(spark, sf_dir, "labels")).where(_fold() != 0))
    out = toxicity.score(docs, model)
    return out.select("doc_id", (_fold() == 0).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op5_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = substring_dedup.substring_dedup(read(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))


def op6_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = golay_simhash.near_duplicates(read(spark, sf_dir, "documents"))
    return out.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def op7_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = suffix_dedup.suffix_dedup(read(spark, sf_dir, "documents"))
    gone = F.aggregate("removed", F.lit(0).cast("long"), lambda n, s: n + s["end"] - s["start"])
    return out.select("doc_id", "n_bytes", gone.alias("n_removed"), F.size("removed").cast("long").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256"))


def op8_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = mixing.mix_sources(read(spark, sf_dir, "documents"))
    return out.select("doc_id", "size", "source_size", F.round("target", 6).alias("target"), "taken")


def op9_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license_scan.license_scan(read(spark, sf_dir, "documents")).drop("spans")


def op10_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rankmerge import _tokenizer_assets

    out = byte_bpe.bpe_encode(read(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), decoded=True)
    return out.select("doc_id", "n_tokens", F.sha2("ids", 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (
        op1_fingerprints, op2_lm_scores, op3_topk_search, op4_toxicity, op5_substring_dedup, op6_near_duplicates, op7_suffix_dedup, op8_mixing, op9_license_scan, op10_byte_bpe, pipeline)}


OP3_SQL = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(1024 * CAST(x AS DOUBLE)) AS BIGINT)) AS v
  FROM embeddings
  WHERE embedding IS NOT NULL AND len(embedding) > 0
    AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), s AS (
  SELECT q.vec_id AS query_id, d.vec_id AS vec_id, CAST(list_dot_product(CAST(q.v AS DOUBLE[]), CAST(d.v AS DOUBLE[])) AS BIGINT) AS score
  FROM v q JOIN v d ON q.vec_id % 100 = 0 AND d.vec_id <> q.vec_id
), r AS (
  SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s
)
SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, score FROM r WHERE rank <= 10
"""

OP7_SQL = """
WITH d AS (SELECT doc_id, encode(coalesce(text, '')) AS b, hex(encode(coalesce(text, ''))) AS h FROM documents),
w AS (
  SELECT doc_id, p, md5(substr(h, 2 * p + 1, 100)) AS k
  FROM d, LATERAL (SELECT unnest(range(0, greatest(0, octet_length(b) - 49))) AS p)
), f AS (SELECT doc_id, p, min(doc_id) OVER (PARTITION BY k) AS first_doc FROM w),
r AS (SELECT doc_id, p FROM f WHERE first_doc < doc_id),
g AS (
  SELECT doc_id, p, CASE WHEN p - lag(p) OVER (PARTITION BY doc_id ORDER BY p) <= 50 THEN 0 ELSE 1 END AS new FROM r
), i AS (SELECT doc_id, p, sum(new) OVER (PARTITION BY doc_id ORDER BY p) AS run FROM g),
s AS (SELECT doc_id, run, min(p) AS a, max(p) + 50 AS z FROM i GROUP BY doc_id, run),
t AS (
  SELECT doc_id, list(struct_pack(a := a, z := z) ORDER BY a) AS spans, sum(z - a) AS gone, count(*) AS n FROM s GROUP BY doc_id
)
SELECT d.doc_id, CAST(octet_length(b) AS BIGINT) AS n_bytes, CAST(coalesce(gone, 0) AS BIGINT) AS n_removed, CAST(coalesce(n, 0) AS BIGINT) AS n_spans,
  sha256(unhex(CASE WHEN spans IS NULL THEN h ELSE
    substr(h, 1, 2 * spans[1].a) || list_aggregate(list_transform(range(1, len(spans) + 1),
      lambda i: substr(h, 2 * spans[i].z + 1, 2 * (coalesce(spans[i + 1].a, octet_length(b)) - spans[i].z))), 'string_agg', '') END)) AS kept_sha256
FROM d LEFT JOIN t USING (doc_id)
"""

OP5_SQL = """
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
x AS (
  SELECT doc_id, p, md5(array_to_string(w[p:p + 19], ' ')) AS k
  FROM d, LATERAL (SELECT unnest(range(1, greatest(1, len(w) - 18))) AS p)
), f AS (
  SELECT doc_id, p, row_number() OVER (PARTITION BY k ORDER BY doc_id, p) AS n FROM x
), r AS (SELECT DISTINCT doc_id, p + unnest(range(0, 20)) AS q FROM f WHERE n > 1),
g AS (SELECT doc_id, list(q) AS gone, count(*) AS n FROM r GROUP BY doc_id),
o AS (SELECT doc_id, unnest(w) AS word, unnest(range(1, len(w) + 1)) AS q FROM d),
k AS (
  SELECT o.doc_id, string_agg(word, ' ' ORDER BY o.q) AS kept FROM o LEFT JOIN r ON r.doc_id = o.doc_id AND r.q = o.q WHERE r.q IS NULL GROUP BY o.doc_id
)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n, 0) AS BIGINT) AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256
FROM d LEFT JOIN g USING (doc_id) LEFT JOIN k USING (doc_id)
"""

OP8_SQL = """
WITH b AS (
  SELECT doc_id, source, CASE WHEN text IS NULL THEN 0 ELSE len(regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+')) END AS size,
    CAST('0x' || substr(md5(coalesce(CAST(doc_id AS VARCHAR), '') || '|' || CAST(coalesce(length(text), 0) AS VARCHAR)), 1, 12) AS BIGINT) AS h
  FROM documents
), s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM b GROUP BY source),
o AS (SELECT *, 1.0::DOUBLE + (row_number() OVER (ORDER BY encode(source) NULLS LAST) - 1) % 3 AS w FROM s),
c AS (
  SELECT *, sum(source_size) OVER () - coalesce(sum(3 * source_size) OVER z, 0) AS rest, sum(w) OVER () - coalesce(sum(w) OVER z, 0) AS open_w,
    row_number() OVER (ORDER BY source_size / w, source NULLS LAST) AS i
  FROM o WINDOW z AS (ORDER BY source_size / w, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)
), l AS (SELECT arg_min(rest / open_w, i) AS level FROM c WHERE rest / open_w * w <= 3 * source_size),
t AS (
  SELECT source, source_size, least(3.0::DOUBLE * source_size, level * w) AS target FROM c, l
), u AS (SELECT *, CASE WHEN source_size > 0 THEN floor(target / source_size) ELSE 0 END AS whole FROM t),
m AS (
  SELECT b.*, u.source_size, target, whole, target - whole * u.source_size AS budget,
    sum(size) OVER (PARTITION BY b.source ORDER BY h RANGE UNBOUNDED PRECEDING) AS upto, sum(size) OVER (PARTITION BY b.source, h) AS own
  FROM b JOIN u ON b.source IS NOT DISTINCT FROM u.source
)
SELECT doc_id, CAST(size AS BIGINT) AS size, source_size, round(target, 6) AS target,
  CAST(size * (whole + CASE WHEN upto <= budget OR (upto - own <= budget AND budget - (upto - own) > own / 2.0) THEN 1 ELSE 0 END) AS BIGINT) AS taken
FROM m
"""


def oracle_sql() -> dict[str, str]:
    out = {"op3_topk_search": OP3_SQL, "op5_substring_dedup": OP5_SQL, "op7_suffix_dedup": OP7_SQL, "op8_mixing": OP8_SQL}
    import corpus_pipeline

    return out | ({"pipeline": corpus_pipeline.ORACLE_SQL} if corpus_pipeline.ORACLE_SQL else {})
