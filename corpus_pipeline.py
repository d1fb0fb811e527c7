"""From raw documents to token ids: five stages, each of which works on all that the one before kept."""

from __future__ import annotations

from tempagg import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tempagg.llm import mixing, ngram_join, queries, toxicity
from tempagg.llm.line_dedup import line_dedup
from tempagg.runtime import drop_written, materialize, written_mark

RANKS = _tokenizer_assets.path(queries.RANKS)

# What holds for every stage: it takes any columns beside doc_id and text and gives them on unchanged (the last gives its own);
# null texts count as empty; rows of null doc_id pass; an empty table gives an empty table; a row that repeats another one
# meets the same decision as that one.


def _columns(df: DataFrame, docs: DataFrame) -> DataFrame:
    """The columns of documents, n_chars kept true to the text."""
    return df.select(*[F.length("text").cast("long").alias(c) if c == "n_chars" else F.col(c) for c in docs.columns])


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier takes for toxic go (a score of 0.5 counts as toxic); the others stay as they are.

    Null and empty texts stay.  Without usable labels no document goes.
    """
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    model = toxicity.fit(docs, labels)
    return toxicity.toxicity(docs, labels, model=model, keep=tuple(docs.columns)).where("predicted = 0").select(*docs.columns)


def drop_boilerplate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that many sites share go, but for their first occurrence (least doc_id, then position); every document stays.

    Null texts stay null, documents without any line left have an empty text, rows of null doc_id keep their text.
    """
    return _columns(line_dedup(docs), docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each class of near copies the document of least id stays.

    Texts without words are near copies of none.  Rows of one doc_id are one document, which stays or goes whole; rows of
    null doc_id stay.
    """
    classes = ngram_join.ngram_join(docs).where("doc_id != class_id").select("doc_id").distinct()
    return docs.join(classes.hint("merge"), "doc_id", "left_anti").select(*docs.columns)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each row as often as its fitted rate says; a rate's fraction decides by the document's id.

    Null and empty texts have the rate of their prior.  Without usable labels every row stays once.
    """
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    rated = mixing.mix(docs, labels, keep=tuple(docs.columns)).withColumn("_copies", mixing.copies(F.col("doc_id"), F.col("rate"))).where("_copies > 0")
    out = rated.withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("_copies"))))
    return out.select(*[F.col(f"keep_{c}").alias(c) for c in docs.columns])


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of each document, as counts and digests."""
    return queries._encoded(docs)


STAGES = [("toxicity", drop_toxic), ("line dedup", drop_boilerplate), ("n-gram Jaccard join", drop_near_copies), ("mixing sources to target weights", mix_sources), ("byte-level BPE encoding and decoding", encode)]

#: Training, randomised joins and tokenization have no SQL form; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; each is written and read again before the next, and what it wrote on its way then goes."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for i, (_, stage) in enumerate(STAGES):
        mark = written_mark()
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            between = written_mark()
            docs = materialize(docs, "pipeline")
            drop_written(spark, mark, keep_from=between)
    return docs
