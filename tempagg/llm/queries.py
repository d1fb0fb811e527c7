"""The queries of this subpackage: each applies one operator to its whole table."""

from __future__ import annotations

from tempagg import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tempagg.llm import ann, bpe, html_text, line_dedup, mixing, ngram_join, secrets, suffix_dedup, topk, toxicity

RANKS = "byte_bpe_50k.tiktoken"


def _read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def op1_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.suffix_dedup(_read(spark, sf_dir, "documents")).select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256")


def op2_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = line_dedup.line_dedup(_read(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_lines", "n_removed", F.length("text").cast("long").alias("kept_chars"), F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256"))


OP2_SQL = f"""
WITH lines AS (
  SELECT doc_id, coalesce(source, '') AS site, unnest(string_split(coalesce(text, ''), chr(10))) AS line,
         unnest(range(len(string_split(coalesce(text, ''), chr(10))))) AS pos
  FROM documents),
bare AS (SELECT doc_id, site, line, pos, regexp_replace(line, '^\\s+|\\s+$', '', 'g') AS t FROM lines),
boiler AS (
  SELECT t, min(struct_pack(d := doc_id, a := pos)) AS first FROM bare WHERE length(t) >= 1
  GROUP BY t HAVING count(DISTINCT site) >= {line_dedup.MIN_SITES}),
flagged AS (
  SELECT b.*, x.t IS NOT NULL AND NOT (x.first.d = b.doc_id AND x.first.a = b.pos) AS gone FROM bare b LEFT JOIN boiler x ON b.t = x.t),
kept AS (
  SELECT doc_id, count(*) AS n_lines, count(*) FILTER (WHERE gone) AS n_removed,
         coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT gone), '') AS text
  FROM flagged GROUP BY doc_id)
SELECT d.doc_id, CASE WHEN d.text IS NULL THEN 0 ELSE k.n_lines END AS n_lines, k.n_removed,
       CASE WHEN d.text IS NULL THEN NULL ELSE length(k.text) END AS kept_chars, sha256(k.text) AS kept_sha256
FROM documents d JOIN kept k USING (doc_id)
"""


def op3_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.toxicity(_read(spark, sf_dir, "documents"), _read(spark, sf_dir, "labels"))


def op4_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_text.extract_text(_read(spark, sf_dir, "pages"))


def op5_secret_scans(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = secrets.secret_scan(_read(spark, sf_dir, "documents"), _tokenizer_assets.path(RANKS), _tokenizer_assets.PATTERN)
    return out.select("doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans", "n_random")


def _encoded(docs: DataFrame) -> DataFrame:
    """Digests of ids and decoded bytes: decimal ids joined by one space."""
    out = bpe.bpe_encode(docs, _tokenizer_assets.path(RANKS), _tokenizer_assets.PATTERN)
    return out.select("doc_id", F.size("ids").cast("long").alias("n_tokens"), F.sha2(F.array_join(F.col("ids").cast("array<string>"), " "), 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"))


def op6_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _encoded(_read(spark, sf_dir, "documents"))


def op7_nearest_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ann.nearest(_read(spark, sf_dir, "embeddings"), F.col("vec_id") % 100 == 0, 10)


def op8_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_join.ngram_join(_read(spark, sf_dir, "documents"))


def op9_exact_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return topk.exact_topk(_read(spark, sf_dir, "embeddings"), F.col("vec_id") % 100 == 0, 10)


OP9_SQL = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(1024 * CAST(x AS DOUBLE)) AS BIGINT)) AS v FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL
    AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (
  SELECT q.vec_id AS query_id, c.vec_id, CAST(coalesce(list_sum(list_transform(list_zip(q.v, c.v), lambda p: p[1] * p[2])), 0) AS BIGINT) AS score
  FROM v q JOIN v c ON q.vec_id % 100 = 0 AND c.vec_id <> q.vec_id AND len(c.v) = len(q.v))
SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score
FROM s QUALIFY rank <= 10
"""


def op10_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = mixing.mix(_read(spark, sf_dir, "documents"), _read(spark, sf_dir, "labels"))
    return out.withColumn("copies", mixing.copies(F.col("doc_id"), F.col("rate")))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict:
    fs = (op1_suffix_dedup, op2_line_dedup, op3_toxicity, op4_html_extraction, op5_secret_scans, op6_byte_bpe, op7_nearest_neighbours, op8_ngram_join, op9_exact_topk, op10_source_mixing, pipeline)
    return {f.__name__: f for f in fs}


def oracle_sql() -> dict[str, str]:
    return {"op2_line_dedup": OP2_SQL, "op9_exact_topk": OP9_SQL}
