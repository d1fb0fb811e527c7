"""How far rows are from time order, and recipes that disturb the order by a given measure."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tempagg.functions.model import INF, IntervalRelation
from tempagg.plans.prefix import cut_points, shard_of
from tempagg.runtime import materialize_with


def dense_rank_of(df: DataFrame, order: list[str], name: str, shards: int | None = None) -> DataFrame:
    """Positions 0, 1, … in the given order, in two levels: within shards of the first key, and over their sizes."""
    shares = [i / 256 for i in range(1, 256)]
    df, seen = materialize_with(df, "ranked", marks=F.percentile_approx(order[0], shares, 20_000))
    n = shards or max(df.sparkSession.sparkContext.defaultParallelism, -(-seen["rows"] // 1_000_000))
    marks = seen["marks"] or []
    cuts = sorted({int(marks[i * len(marks) // n]) for i in range(1, min(n, 256))}) if marks and n <= 256 else cut_points(df, order[0], n)
    keyed = df.withColumn("_sh", shard_of(F.col(order[0]), cuts))
    inside = F.row_number().over(Window.partitionBy("_sh").orderBy(*order)) - 1
    sizes = keyed.groupBy("_sh").agg(F.count("*").alias("_n"))
    base = sizes.select(F.col("_sh").alias("_b"), F.coalesce(F.sum("_n").over(Window.orderBy("_sh").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_base"))
    return keyed.withColumn("_in", inside).join(F.broadcast(base), F.col("_sh") == F.col("_b")).withColumn(name, (F.col("_in") + F.col("_base")).cast("long")).drop("_sh", "_in", "_b", "_base")


def total_order(rel: IntervalRelation) -> DataFrame:
    """Rows with their place in arrival (pos) and in time order (rank): by start, then end, equal intervals as they came."""
    rows = rel.rows(extra=(rel.seq,)).withColumnRenamed(rel.seq, "seq")
    return dense_rank_of(dense_rank_of(rows, ["seq", "s", "e"], "pos"), ["s", "e", "seq"], "rank")


def displacement(rel: IntervalRelation) -> DataFrame:
    """seq, pos, rank, disp: how many places each row is from where it belongs."""
    return total_order(rel).select("seq", "pos", "rank", F.abs(F.col("pos") - F.col("rank")).alias("disp"))


def displacement_histogram(rel: IntervalRelation) -> DataFrame:
    return displacement(rel).groupBy("disp").agg(F.count("*").alias("n"))


def k_orderedness(rel: IntervalRelation) -> DataFrame:
    """k: the greatest displacement; 0 if sorted or empty."""
    return displacement(rel).agg(F.coalesce(F.max("disp"), F.lit(0)).alias("k"))


def percentage_of(hist: DataFrame, k: int | None = None, by: tuple[str, ...] = ()) -> DataFrame:
    """by…, k, percentage of a histogram (by…, disp, n): the share of the greatest possible total displacement."""
    kk = F.lit(k).cast("long") if k is not None else F.max("disp")
    sums = [kk.alias("k"), F.sum("n").alias("rows"), F.sum(F.col("disp") * F.col("n")).alias("t")]
    got = hist.groupBy(*by).agg(*sums) if by else hist.agg(*sums)
    return got.select(*by, F.coalesce("k", F.lit(0)).alias("k"), F.when((F.col("k") > 0) & (F.col("rows") > 0), F.col("t") / (F.col("k") * F.col("rows"))).otherwise(0.0).alias("percentage"))


def k_ordered_percentage(rel: IntervalRelation, k: int | None = None) -> DataFrame:
    return percentage_of(displacement_histogram(rel), k)


def retroactive_bound(rel: IntervalRelation, recorded: Column) -> DataFrame:
    """The longest delay between a row's start and its recording."""
    return rel.df.agg(F.max(recorded - F.col(rel.start)).alias("bound"))


def long_lived_share(rel: IntervalRelation, lifespan: int, lo: float = 0.2, hi: float = 0.8) -> DataFrame:
    size = F.col("e") - F.col("s") + 1
    return rel.rows().where(F.col("e") < INF).agg(F.count("*").alias("rows"), F.count_if((size >= lo * lifespan) & (size <= hi * lifespan)).alias("long_lived"))


def boundary_count(rel: IntervalRelation, approx: bool = False) -> DataFrame:
    """Unique boundaries besides the origin, and the constant intervals they make."""
    t = rel.rows().select(F.explode(F.when(F.col("e") < INF, F.array(F.col("s"), F.col("e") + 1)).otherwise(F.array("s"))).alias("t")).where("t > 0")
    u = F.approx_count_distinct("t") if approx else F.countDistinct("t")
    return t.agg(u.alias("u")).select("u", (F.col("u") + 1).alias("c"))


def perturb(rel: IntervalRelation, k: int, percentage: float) -> IntervalRelation:
    """The rows put in time order, then disturbed: in blocks of 2k, pairs k apart change places.

    Pairs are numbered through all blocks; pair t does so if floor((t+1) p) > floor(t p), so the k-ordered-percentage comes to p and
    the orderedness to k.  An incomplete last block stays in order.  The new arrival order is ``seq``.
    """
    rows = rel.rows(extra=(rel.seq,)).withColumnRenamed(rel.seq, "old")
    at = dense_rank_of(rows, ["s", "e", "old"], "at")
    n = at.count()
    block, inside = F.floor(F.col("at") / (2 * k)), F.col("at") % (2 * k)
    t = block * k + inside % k
    p = F.lit(str(percentage)).cast("decimal(10,6)")
    swapped = (F.floor((t + 1).cast("decimal(18,0)") * p) > F.floor(t.cast("decimal(18,0)") * p)) & ((block + 1) * (2 * k) <= n)
    seq = F.when(swapped, F.when(inside < k, F.col("at") + k).otherwise(F.col("at") - k)).otherwise(F.col("at"))
    return replace(rel, df=at.select("s", "e", "v", "old", "at", seq.cast("long").alias("seq")), start="s", end="e", value="v", seq="seq")
