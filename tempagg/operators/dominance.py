"""Counts of pairs of intervals, without making the pairs.

Overlap and containment both say that one side's point lies below the other's in two dimensions.  All points are put in
order of the first and, separately, of the second, each order cut into parts.  A pair whose parts differ in both orders is
counted by a table of parts; one within a part of the first order by that part; one whose first parts differ, within a part
of the second, by that one.  A part is a range of positions and not of values, so equal values do not crowd one.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tempagg.runtime import materialize, materialize_with, ship

#: Points of a part aimed at.
PART = 100_000


def weighed(place: np.ndarray, height: np.ndarray, low: np.ndarray, high: np.ndarray) -> int:
    """Sum of low[i] * high[j] over all i, j with place[i] < place[j] and height[i] < height[j].  Both are permutations of 0, 1, …"""
    order = np.argsort(place)
    h, low, high, total = height[order], low[order], high[order], 0
    for bit in range(max(1, len(h)).bit_length() - 1, -1, -1):
        one = (h >> bit) & 1 == 1
        node = h >> (bit + 1)
        before = np.concatenate([[0], np.cumsum(np.where(one, 0, low))])
        first = np.concatenate([[True], node[1:] != node[:-1]]) if len(h) else np.zeros(0, bool)
        start = np.maximum.accumulate(np.where(first, np.arange(len(h)), 0))
        total += int(np.sum(np.where(one, high * (before[:-1] - before[start]), 0)))
        turn = np.argsort(h >> bit, kind="stable")
        h, low, high = h[turn], low[turn], high[turn]
    return total


def _ranks(*keys: np.ndarray) -> np.ndarray:
    """Places of rows by several keys, the first of most weight."""
    out = np.empty(len(keys[0]), np.int64)
    out[np.lexsort(keys[::-1])] = np.arange(len(out))
    return out


def _inside(across: bool, g: list[str]):
    def run(key, table):
        import pyarrow as pa

        from tempagg.plans.strategies import _codes

        c = {n: table.column(n).to_numpy() for n in ("x", "y", "side", "low", "high", "p")}
        group = _codes(table, g)  # up in the one order and down in the other, so no pair of different groups is below in both
        height = _ranks(-group, c["y"], c["side"])
        # Within a part of the second order only pairs of different first parts are open: of equal ones the upper side comes first.
        place = _ranks(group, c["p"], 1 - c["side"]) if across else _ranks(group, c["x"], c["side"])
        return pa.table({"n": pa.array([weighed(place, height, c["low"], c["high"])], pa.int64())})

    return run


def dominated(points: DataFrame, g: list[str]) -> DataFrame:
    """n: the sum of low * high over pairs of a lower point (side 0) and an upper one (side 1) of equal group, x <= x and y <= y.

    ``points``: group columns ``g`` and long columns x, y, side, low (0 for upper points) and high (0 for lower ones).
    """
    ship(points.sparkSession)
    few = points.groupBy(*g, "x", "y", "side").agg(F.sum("low").alias("low"), F.sum("high").alias("high"))
    few, seen = materialize_with(few, "points")
    n = max(points.sparkSession.sparkContext.defaultParallelism, -(-seen["rows"] // PART))
    first = materialize(few.repartitionByRange(n, *g, "x", "side", "y").withColumn("p", F.spark_partition_id()), "points")
    both = materialize(first.repartitionByRange(n, *[F.col(c).desc() for c in g], "y", "side", "x").withColumn("q", F.spark_partition_id()), "points")
    within_p = both.groupBy("p").applyInArrow(_inside(False, g), "n long")
    within_q = both.groupBy("q").applyInArrow(_inside(True, g), "n long")
    # Lower points in parts before both: sums along q within each p, then along p within each q, over a row a pair of parts.
    cells = materialize(both.groupBy("p", "q").agg(F.sum("low").alias("low"), F.sum("high").alias("high")), "cells")
    grid = cells.select("p").distinct().crossJoin(cells.select("q").distinct()).join(cells, ["p", "q"], "left").na.fill(0, ["low", "high"])
    back = lambda by, along: Window.partitionBy(by).orderBy(along).rowsBetween(Window.unboundedPreceding, -1)
    grid = grid.withColumn("below", F.coalesce(F.sum("low").over(back("p", "q")), F.lit(0)))
    apart = grid.select((F.coalesce(F.sum("below").over(back("q", "p")), F.lit(0)) * F.col("high")).alias("n"))
    return reduce(DataFrame.unionByName, (within_p, within_q, apart)).agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"))


def pair_count(rows: DataFrame, relation: str, s: str, e: str, differ: tuple[str, ...]) -> DataFrame:
    """n: ordered pairs (a, b) of rows whose intervals overlap ("overlap"), or of which a's contains b's ("contains"), and
    whose columns ``differ`` all do.

    A row with a null in any of these columns is in no pair.  Pairs that agree in some of the columns are counted in groups of
    their own and taken off: all pairs, less those equal in one column, plus those equal in two, and so on.
    """
    lower, upper = (F.col(s), -F.col(e)), ((F.col(e), -F.col(s)) if relation == "overlap" else (F.col(s), -F.col(e)))
    kept = rows.where(reduce(lambda a, c: a & F.col(c).isNotNull(), (s, e, *differ), F.lit(True))).groupBy(s, e, *differ).agg(F.count("*").alias("_n"))
    terms = [[c for i, c in enumerate(differ) if m >> i & 1] for m in range(1 << len(differ))]
    wide = kept.withColumn("_term", F.explode(F.sequence(F.lit(0), F.lit(len(terms) - 1))))
    sign = F.element_at(F.array(*[F.lit((-1) ** len(t)) for t in terms]), F.col("_term") + 1)
    group = [F.when(F.expr(f"_term >> {i} & 1 = 1"), F.col(c)).alias(f"_g{i}") for i, c in enumerate(differ)]
    side = F.explode(F.array(*[F.struct(x.cast("long").alias("x"), y.cast("long").alias("y"), F.lit(i).cast("long").alias("side")) for i, (x, y) in enumerate((lower, upper))]))
    wide = wide.select("_term", *group, "_n", sign.alias("_sign"), side.alias("_p")).select("_term", *[f"_g{i}" for i in range(len(differ))], "_p.*", "_n", "_sign")
    low, high = F.when(F.col("side") == 0, F.col("_n")).otherwise(0), F.when(F.col("side") == 1, F.col("_n") * F.col("_sign")).otherwise(0)
    g = ["_term", *[f"_g{i}" for i in range(len(differ))]]
    return dominated(wide.select(*g, "x", "y", "side", low.cast("long").alias("low"), high.cast("long").alias("high")), g)
