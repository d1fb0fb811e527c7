"""Ordered folds over a distributed time-line, in two levels: within shards, and over one summary row a shard."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Cuts up to which a shard is found by nested comparisons, inside generated code; beyond, by binary search in an array.
NESTED = 63


def cut_points(df: DataFrame, t: str, shards: int) -> list[int]:
    """At most ``shards - 1`` instants that cut the values of ``t`` into even shares (an approximate quantile sketch)."""
    if shards < 2:
        return []
    share = [i / shards for i in range(1, shards)]
    got = df.agg(F.percentile_approx(t, [*share], max(10_000, 20 * shards)).alias("q")).first().q or []
    return sorted({int(x) for x in got if x > 0})


def literal_array(xs: list[int]) -> Column:
    """An array of constants, one literal in the plan however long."""
    return F.split(F.lit(",".join(map(str, xs))), ",").cast("array<bigint>")


def shard_of(t: Column, cuts: list[int]) -> Column:
    """Shard number of an instant: how many cuts do not exceed it."""

    def tree(lo: int, hi: int) -> Column:
        if lo == hi:
            return F.lit(lo)
        mid = (lo + hi) // 2
        return F.when(t < F.lit(cuts[mid]).cast("long"), tree(lo, mid)).otherwise(tree(mid + 1, hi))

    if len(cuts) <= NESTED:
        return tree(0, len(cuts)).cast("int")
    size = 1 << len(cuts).bit_length()
    table = literal_array(cuts)  # beyond its end there is null, which no instant reaches
    steps = F.array(*[F.lit(size >> i) for i in range(1, size.bit_length())])
    return F.aggregate(steps, F.lit(0), lambda at, step: at + F.when(F.get(table, at + step - 1) <= t, step).otherwise(0)).cast("int")


def _same(by: list[str], shard: str | None = None) -> Column:
    """Equality with the columns of the same names and a leading underscore, null-safe for groups."""
    out = F.col(shard) == F.col("_shard") if shard else F.lit(True)
    for c in by:
        out = out & F.col(c).eqNullSafe(F.col(f"_{c}"))
    return out


def with_ends(df: DataFrame, by: list[str], horizon: int, start: str = "iv_start", end: str = "iv_end", shard: str = "shard") -> DataFrame:
    """Add each interval's end: one before the next start of its group, or the horizon for the last.

    The start after a shard's last interval lies in the shard itself, as a row more for each shard: no join, in which a plan
    might send either side through the driver.
    """
    w = Window.partitionBy(*by, shard).orderBy(start)
    firsts = df.groupBy(*by, shard).agg(F.min(start).alias("_first"))
    over = Window.partitionBy(*by).orderBy(shard) if by else Window.orderBy(shard)
    after = firsts.select(*by, shard, F.lead("_first").over(over).alias(start)).where(F.col(start).isNotNull()).withColumn("_after", F.lit(True))
    out = df.withColumn("_after", F.lit(False)).unionByName(after, allowMissingColumns=True)
    return out.withColumn(end, F.coalesce(F.lead(start).over(w) - 1, F.lit(horizon))).where("not _after").drop("_after")


def fold(df: DataFrame, by: list[str], t: str, sums: list[str], horizon: int, shard: str = "shard") -> DataFrame:
    """by…, iv_start, iv_end, running sums, shard: the sweep over boundary changes.

    One summary (a row a shard and group) gives both what came before a shard and where the next one starts.  It reads
    the same columns as the shards' own pass, so the exchange below both is made once.
    """
    w = Window.partitionBy(*by, shard).orderBy(t)
    summary = df.groupBy(*by, shard).agg(F.min(t).alias("_first"), *[F.sum(c).alias(c) for c in sums])
    over = Window.partitionBy(*by).orderBy(shard) if by else Window.orderBy(shard)
    before = over.rowsBetween(Window.unboundedPreceding, -1)
    base = summary.select(*[F.col(c).alias(f"_{c}") for c in by], F.col(shard).alias("_shard"), F.lead("_first").over(over).alias("_next"), *[F.coalesce(F.sum(c).over(before), F.lit(0)).alias(f"_b{c}") for c in sums])
    inside = w.rowsBetween(Window.unboundedPreceding, 0)
    out = df.withColumns({"_lead": F.lead(t).over(w), **{f"_s{c}": F.sum(c).over(inside) for c in sums}}).join(base, _same(by, shard))
    return out.select(*by, F.col(t).alias("iv_start"), F.coalesce(F.col("_lead") - 1, F.col("_next") - 1, F.lit(horizon)).alias("iv_end"), *[(F.col(f"_s{c}") + F.col(f"_b{c}")).cast(df.schema[c].dataType).alias(c) for c in sums], shard)
