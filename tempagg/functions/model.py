"""Interval relations: rows valid over closed intervals of instants, from origin 0 to a horizon without end."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: The greatest instant. ``end + 1`` is formed only below it.
INF = 9223372036854775807


def day_instant(ts: Column, origin: str = "1995-01-01") -> Column:
    """Whole days since ``origin``."""
    return F.datediff(F.to_date(ts), F.lit(origin).cast("date")).cast("long")


def micro_instant(ts: Column) -> Column:
    """Microseconds since 1970 of a timestamp without time zone; the session's zone plays no part."""
    whole = F.datediff(F.to_date(ts), F.lit("1970-01-01").cast("date")).cast("long") * 86_400_000_000
    return whole + (F.hour(ts) * 3600 + F.minute(ts) * 60).cast("long") * 1_000_000 + (F.date_part(F.lit("SECOND"), ts) * 1_000_000).cast("long")


def tick_instant(ts: Column, start_day: str = "2024-01-01", micros: int = 2_592_000) -> Column:
    """Ticks of ``micros`` microseconds since a day: 30 days make a million."""
    zero = F.datediff(F.lit(start_day).cast("date"), F.lit("1970-01-01").cast("date")).cast("long") * 86_400_000_000
    return ((micro_instant(ts) - zero) / micros).cast("decimal(38,10)").cast("long") if micros == 1 else F.floor((micro_instant(ts) - zero) / F.lit(micros)).cast("long")


@dataclass(frozen=True)
class IntervalRelation:
    """A frame with declared roles: ``start``, ``end`` (closed, null: open), value, arrival order, group columns.

    Null starts mean the origin, null ends no end; intervals that end before they start hold at no instant and are
    left out.  ``known_from``/``known_to``: a second pair of stamps, used only to choose what was known at ``as_known``.
    """

    df: DataFrame
    start: str = "s"
    end: str = "e"
    value: str | None = "v"
    seq: str | None = None
    by: tuple[str, ...] = field(default=())

    @staticmethod
    def events(df: DataFrame, at: str, **roles) -> IntervalRelation:
        """Events hold at a single instant."""
        return IntervalRelation(df, at, at, **roles)

    def as_known(self, instant: int, known_from: str, known_to: str) -> IntervalRelation:
        """The rows recorded at an instant, by a second pair of stamps."""
        k = F.lit(instant)
        return replace(self, df=self.df.where((F.coalesce(F.col(known_from), F.lit(0)) <= k) & (F.coalesce(F.col(known_to), F.lit(INF)) >= k)))

    def rows(self, by: tuple[str, ...] | list[str] = (), where: Column | None = None, window: tuple[int, int] | None = None, extra: tuple[str, ...] = ()) -> DataFrame:
        """by…, s, e, v: qualified, pruned to the columns that matter, clipped to ``window``."""
        df = self.df if where is None else self.df.where(where)
        s = F.greatest(F.lit(0), F.coalesce(F.col(self.start), F.lit(0))).cast("long")
        e = F.coalesce(F.col(self.end), F.lit(INF)).cast("long")
        v = F.col(self.value) if self.value else F.lit(None).cast("long")
        out = df.select(*by, s.alias("s"), e.alias("e"), v.alias("v"), *[F.col(c) for c in extra if c not in by]).where("s <= e")
        if window:
            a, b = window
            out = out.where((F.col("s") <= b) & (F.col("e") >= a)).withColumns({"s": F.greatest("s", F.lit(a)), "e": F.when(F.col("e") >= b, F.lit(b)).otherwise(F.col("e"))})
        return out
