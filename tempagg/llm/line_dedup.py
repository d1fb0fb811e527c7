"""Removal of boilerplate lines that many sites share.

The *spread* of a line is the number of distinct sites it occurs on.  Sketches of sites (HyperLogLog) are made for each line
hash straight from the lines, within the tasks that read them, and merge by aggregation: a line that a third of all
documents share costs one sketch a task.  The estimate alone decides on a line that is clearly above or below the
threshold; only lines whose estimate lies within the sketch's error of it get an exact distinct count.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tempagg.runtime import materialize

MIN_SITES, LG_K = 8, 12
#: Line hashes (16 bytes each) up to which a set of them is broadcast; beyond it joins exchange both sides.
BROADCAST = 200_000


def _bare(line: Column) -> Column:
    """A line, its outer white space removed."""
    return F.regexp_replace(line, r"^\s+|\s+$", "")


def _hash(bare: Column) -> Column:
    """128 bits of a bare line."""
    return F.struct(F.xxhash64(bare).alias("a"), F.xxhash64(F.lit("line"), bare).alias("b"))


def _lines(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n")


def line_hashes(docs: DataFrame, min_chars: int = 1) -> DataFrame:
    """(doc_id, site, at, h) of every line of at least ``min_chars`` characters besides white space."""
    hashed = F.transform(F.transform(_lines(F.col("text")), _bare), lambda t: F.when(F.length(t) >= min_chars, _hash(t)))
    return (
        docs.select("doc_id", F.coalesce("source", F.lit("")).alias("site"), F.posexplode(hashed).alias("at", "h"))
        .where("h is not null")
        .select("doc_id", "site", "at", F.col("h.a").alias("ha"), F.col("h.b").alias("hb"))
    )


def _beside(keys: DataFrame) -> DataFrame:
    """Keys for the far side of a join: broadcast if they are few (counted), else merged in."""
    return F.broadcast(keys) if keys.limit(BROADCAST + 1).count() <= BROADCAST else keys.hint("merge")


def shared_lines(lines: DataFrame, min_sites: int = MIN_SITES, lg_k: int = LG_K) -> DataFrame:
    """(ha, hb, first) of lines on at least ``min_sites`` sites; ``first`` is the least (doc_id, at) that has it."""
    margin = 4 * 1.04 / (2 ** (lg_k / 2))
    low, high = min_sites * (1 - margin) - 1, min_sites * (1 + margin) + 1
    spread = F.hll_sketch_estimate(F.hll_sketch_agg("site", F.lit(lg_k)))
    sketched = lines.groupBy("ha", "hb").agg(spread.alias("spread"), F.min(F.struct("doc_id", "at")).alias("first"))
    wide = materialize(sketched.where(F.col("spread") >= low), "lines")
    sure, near = wide.where(F.col("spread") > high), wide.where(F.col("spread") <= high)
    again = lines.join(_beside(near.select("ha", "hb")), ["ha", "hb"], "left_semi")
    exact = again.groupBy("ha", "hb").agg(F.countDistinct("site").alias("k")).where(F.col("k") >= min_sites).select("ha", "hb")
    return sure.select("ha", "hb", "first").unionByName(near.join(exact, ["ha", "hb"], "left_semi").select("ha", "hb", "first"))


def line_dedup(docs: DataFrame, min_sites: int = MIN_SITES, lg_k: int = LG_K, min_chars: int = 1) -> DataFrame:
    """All columns of ``docs`` with the boilerplate taken out of ``text``, plus n_lines and n_removed.

    A line is what ends at a newline; it is compared without its outer white space, and lines of fewer than
    ``min_chars`` characters stay.  Of a line that at least ``min_sites`` distinct sources share (a null source is one
    site), the occurrence of least (doc_id, position) stays, so its text is not lost; the others go.  Nulls: null text
    stays null with no line, rows of null doc_id pass unchanged.  Rows are never dropped: a document may end up empty.
    doc_id names a row; repeated doc_ids share their decisions.  Extra columns pass through; n_lines and n_removed replace
    columns of these names.  An empty table gives an empty result.
    """
    lines = line_hashes(docs.where("doc_id is not null"), min_chars)
    boiler = materialize(shared_lines(lines, min_sites, lg_k), "boilerplate")
    gone = (
        lines.join(_beside(boiler), ["ha", "hb"])
        .where(~((F.col("doc_id") == F.col("first.doc_id")) & (F.col("at") == F.col("first.at"))))
        .groupBy("doc_id")
        .agg(F.collect_set("at").alias("_gone"))
    )
    cols = [c for c in docs.columns if c not in ("n_lines", "n_removed")]
    out = docs.select(*cols).join(gone.withColumnRenamed("doc_id", "_doc"), F.col("doc_id") == F.col("_doc"), "left")
    every = F.sequence(F.lit(0), F.size(_lines(F.col("text"))) - 1)
    left = F.array_join(F.transform(F.array_except(every, F.col("_gone")), lambda i: F.get(F.col("_split"), i)), "\n")
    out = out.withColumn("_split", F.when(F.col("_gone").isNotNull(), _lines(F.col("text"))))
    return out.select(
        *[F.when(F.col("_gone").isNull(), F.col("text")).otherwise(left).alias("text") if c == "text" else F.col(c) for c in cols],
        F.when(F.col("text").isNull(), 0).otherwise(F.size(_lines(F.col("text")))).cast("long").alias("n_lines"),
        F.coalesce(F.size("_gone"), F.lit(0)).cast("long").alias("n_removed"),
    )
