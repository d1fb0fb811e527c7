"""SQL surface: table functions and vectorised functions over intervals."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import AnalyzeArgument, AnalyzeResult, udtf
from pyspark.sql.types import LongType, StructType

from tempagg.functions.model import INF


def interval_text(s, e):
    """``[a,b]`` with an open end shown as infinity."""
    return F.concat(F.lit("["), s.cast("string"), F.lit(","), F.when(e == INF, F.lit("∞")).otherwise(e.cast("string")), F.lit("]"))


def day_text():
    """Vectorised: day instants as ISO dates."""

    @F.pandas_udf("string")
    def iso(days: pd.Series) -> pd.Series:
        return (pd.Timestamp("1995-01-01") + pd.to_timedelta(days, unit="D")).dt.strftime("%Y-%m-%d")

    return iso


def midrange():
    """A user-defined aggregate over Arrow batches: half the sum of least and greatest."""

    @F.pandas_udf("double")
    def mid(v: pd.Series) -> float:
        return (v.min() + v.max()) / 2.0

    return mid


@udtf
class TemporalCount:
    """temporal_count(TABLE(r) PARTITION BY g ORDER BY (s, e)): counts over constant intervals, as a stream of ordered rows.

    Columns besides s and e are taken for those of the partition and go along.  Memory holds the rows that are open at once.
    """

    @staticmethod
    def analyze(rows: AnalyzeArgument) -> AnalyzeResult:
        assert rows.isTable
        schema = StructType([f for f in rows.dataType.fields if f.name not in ("s", "e")])
        return AnalyzeResult(schema=schema.add("iv_start", LongType()).add("iv_end", LongType()).add("cnt", LongType()))

    def __init__(self):
        import heapq

        self.heap, self.push, self.pop = [], heapq.heappush, heapq.heappop
        self.at, self.n, self.key = 0, 0, ()

    def _until(self, t):
        while self.heap and self.heap[0] < t:
            e = self.heap[0]
            if e + 1 > self.at:
                yield *self.key, self.at, e, self.n
                self.at = e + 1
            self.pop(self.heap)
            self.n -= 1

    def eval(self, row):
        s, e = row["s"], row["e"]
        self.key = tuple(v for c, v in row.asDict().items() if c not in ("s", "e"))
        yield from self._until(s)
        if s > self.at:
            yield *self.key, self.at, s - 1, self.n
            self.at = s
        self.n += 1
        if e < INF:
            self.push(self.heap, e)

    def terminate(self):
        yield from self._until(INF)
        yield *self.key, self.at, INF, self.n


@udtf(returnType="level int, block long")
class DyadicBlocks:
    """dyadic_blocks(s, e): aligned blocks that tile a closed interval, at most two a level."""

    def eval(self, s: int, e: int):
        b, level = e + 1, 0
        while s < b:
            if s & 1:
                yield level, s
                s += 1
            if b & 1:
                b -= 1
                yield level, b
            s, b, level = s >> 1, b >> 1, level + 1


@udtf(returnType="span long, span_start long, span_end long")
class Spans:
    """spans(s, e, step): the fixed-length spans that an interval touches."""

    def eval(self, s: int, e: int, step: int):
        for i in range(s // step, e // step + 1):
            yield i, i * step, (i + 1) * step - 1


def register(spark: SparkSession) -> None:
    """Make the table functions known to SQL."""
    spark.udtf.register("temporal_count", TemporalCount)
    spark.udtf.register("dyadic_blocks", DyadicBlocks)
    spark.udtf.register("spans", Spans)


__all__ = ["day_text", "interval_text", "midrange", "register"]
