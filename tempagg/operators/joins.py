"""Joins over intervals: overlap, containment, instants in intervals, as-of, and step functions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tempagg.functions.model import INF
from tempagg.plans.prefix import cut_points, shard_of


CELLS = 256


def time_cuts(left: DataFrame, right: DataFrame, ls: str, le: str, rs: str, re: str, cells: int = CELLS) -> list[int]:
    """Starts of cells that share out the starts and ends of both sides evenly; one pass over the two columns of each.

    There are fewer cells the longer the intervals are beside the whole time, so that one touches a few cells on average.
    """
    share = [i / cells for i in range(1, cells)]
    both = left.select(F.col(ls).cast("long").alias("s"), F.col(le).cast("long").alias("e")).unionByName(right.select(F.col(rs).cast("long").alias("s"), F.col(re).cast("long").alias("e")))
    end = F.when(F.col("e") < INF, F.col("e"))
    got = both.agg(F.percentile_approx("s", share, 20 * cells).alias("s"), F.percentile_approx(end, share, 20 * cells).alias("e"), F.min("s").alias("a"), F.max(F.coalesce(end, F.col("s"))).alias("b"), F.avg((end - F.col("s")).cast("double")).alias("size")).first()
    if got.a is None:
        return []
    n = int(max(1, min(cells, 4 * (got.b - got.a + 1) / ((got.size or 0) + 1))))
    marks = sorted((got.s or [])[::2] + (got.e or [])[1::2])
    return sorted({int(marks[i * len(marks) // n]) for i in range(1, n)}) if marks else []


def overlap_join(left: DataFrame, right: DataFrame, ls: str, le: str, rs: str, re: str, on: list[tuple[str, str]] = (), how: str = "inner", algo: str = "cell", cuts: list[int] | None = None, salt: int = 1) -> DataFrame:
    """Pairs of intervals with an instant in common (closed ends).

    ``algo="nlj"`` leaves the join to a nested loop; ``"cell"`` deals both sides to cells of the time-line, joins on the cell and
    keeps a pair only in the cell of the later start, so each pair comes once.  ``cuts``: starts of the cells but the first; by
    default quantiles of the data, so that crowded times have narrow cells.  ``salt``: tasks that share the right rows of a
    cell, each with all its left ones; for a left side that is small beside the right.  ``how``: inner, left_semi or left_anti
    (left_outer for nlj too).
    """
    meet = (F.col(ls) <= F.col(re)) & (F.col(rs) <= F.col(le))
    for a, b in on:
        meet = meet & F.col(a).eqNullSafe(F.col(b))
    if algo == "nlj":
        return left.join(right, meet, how)
    cuts = time_cuts(left, right, ls, le, rs, re) if cuts is None else cuts
    cell = lambda t: shard_of(F.col(t), cuts)
    if how in ("left_semi", "left_anti"):  # by row numbers, so that columns of any type and repeated rows pass
        told = left.withColumn("_row", F.struct(*left.columns)).withColumn("_key", F.xxhash64(F.to_json("_row")))
        hit = told.select("_row", "_key", ls, le, *[a for a, _ in on if a not in (ls, le)]).withColumn("_lc", F.explode(F.sequence(cell(ls), cell(le))))
        near = right.withColumn("_rc", F.explode(F.sequence(cell(rs), cell(re))))
        keys = hit.join(near, meet & (F.col("_lc") == F.col("_rc")), "left_semi").select(F.col("_key").alias("_hit"), F.to_json("_row").alias("_text")).distinct()
        return told.join(keys, (F.col("_key") == F.col("_hit")) & (F.to_json("_row") == F.col("_text")), how).select(*left.columns)
    x = left.withColumn("_lc", F.explode(F.sequence(cell(ls), cell(le))))
    y = right.withColumn("_rc", F.explode(F.sequence(cell(rs), cell(re))))
    same = F.col("_lc") == F.col("_rc")
    if salt > 1:
        x = x.withColumn("_ls", F.explode(F.sequence(F.lit(0), F.lit(salt - 1))))
        y = y.withColumn("_rs", F.pmod(F.xxhash64(*[c for c in right.columns]), F.lit(salt)).cast("int"))
        same = same & (F.col("_ls") == F.col("_rs"))
    home = shard_of(F.greatest(F.col(ls), F.col(rs)), cuts)
    return x.join(y, meet & same & (F.col("_lc") == home)).drop("_lc", "_rc", "_ls", "_rs")


def attach_aggregate(rows: DataFrame, result: DataFrame, s: str = "s", e: str = "e", on: list[tuple[str, str]] = (), valid: tuple[str, str] | tuple[int, int] | None = None, cuts: list[int] | None = None, how: str = "inner") -> DataFrame:
    """Each row with the constant intervals that it overlaps, and their aggregates.

    ``valid``: the time that is asked for, instead of the row's own: two columns of the row, or two instants for all rows.
    ``how="left"`` also keeps rows that meet no interval (an empty valid time), with nulls.
    """
    if valid is not None:
        a, b = (F.col(x) if isinstance(x, str) else F.lit(x).cast("long") for x in valid)
        rows = rows.withColumns({"_from": a, "_to": b})
        s, e = "_from", "_to"
    there = rows.where(F.col(s) <= F.col(e))
    out = overlap_join(there, result, s, e, "iv_start", "iv_end", on, cuts=cuts)
    if how == "left":
        out = out.unionByName(rows.where(~F.coalesce(F.col(s) <= F.col(e), F.lit(False))), allowMissingColumns=True)
    return out.drop("_from", "_to")


def point_in_interval(points: DataFrame, at: str, intervals: DataFrame, s: str, e: str, on: list[tuple[str, str]]) -> DataFrame:
    """Points with the intervals that hold them, within equal keys."""
    meet = F.col(at).between(F.col(s), F.col(e))
    for a, b in on:
        meet = meet & F.col(a).eqNullSafe(F.col(b))
    return points.join(intervals, meet)


def as_of(points: DataFrame, at: str, steps: DataFrame, value: str, key: str = "iv_start", by: list[str] = (), shards: int = 16) -> DataFrame:
    """The value of a step function at each point: union and a running last value, in two levels."""
    both = points.select(*by, F.col(at).alias("_t"), F.lit(1).alias("_kind"), F.lit(None).cast(steps.schema[value].dataType).alias("_v"), F.struct(*points.columns).alias("_row")).unionByName(
        steps.select(*by, F.col(key).alias("_t"), F.lit(0).alias("_kind"), F.col(value).alias("_v")), allowMissingColumns=True
    )
    both = both.withColumn("_set", F.when(F.col("_kind") == 0, F.struct("_v"))).withColumn("_shard", shard_of(F.col("_t"), cut_points(points, at, shards)))
    w = Window.partitionBy(*by, "_shard").orderBy("_t", "_kind").rowsBetween(Window.unboundedPreceding, 0)
    lasts = both.where("_kind = 0").groupBy(*by, "_shard").agg(F.max_by("_set", "_t").alias("_lastset"))
    every = both.select(*by, "_shard").distinct().join(lasts, [*by, "_shard"], "left")
    before = (Window.partitionBy(*by) if by else Window.partitionBy()).orderBy("_shard").rowsBetween(Window.unboundedPreceding, -1)
    carry = every.select(*by, "_shard", F.last("_lastset", ignorenulls=True).over(before).alias("_carry"))
    out = both.withColumn("_got", F.last("_set", ignorenulls=True).over(w)).join(carry, [*by, "_shard"])
    return out.where("_kind = 1").select("_row.*", F.coalesce("_got", "_carry")["_v"].alias(value))


def align_steps(a: DataFrame, b: DataFrame, va: str, vb: str) -> DataFrame:
    """Two step functions over their common refinement: iv_start, iv_end, va, vb."""
    x = a.select(F.col("iv_start").alias("_s"), F.col("iv_end").alias("_e"), va)
    y = b.select(F.col("iv_start").alias("_s2"), F.col("iv_end").alias("_e2"), vb)
    out = overlap_join(x, y, "_s", "_e", "_s2", "_e2")
    return out.select(F.greatest("_s", "_s2").alias("iv_start"), F.least("_e", "_e2").alias("iv_end"), va, vb)


__all__ = ["INF", "align_steps", "as_of", "attach_aggregate", "overlap_join", "point_in_interval", "time_cuts"]
