"""Aggregates as states that are lifted from rows, merged, and finished.

Every method moves the same state columns; an aggregate names those it needs and how to finish.  ``invertible`` states
can be taken away again at a row's end, which the boundary sweep needs.  A state with an ``op`` also runs in the kernels; one
without (ordered pairs, sketches) only in the methods that stay in the engine: cover and two_scan.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class State:
    """How a state comes from a row's value, how states merge, and what stands where there is no row."""

    lift: Callable[[Column], Column]
    merge: Callable[[Column], Column]
    empty: object = None
    invertible: bool = False
    op: str | None = None  # kernels: + adds, < and > keep the least and the greatest, | joins bits
    kind: str = "long"


@dataclass(frozen=True)
class Kind:
    """An aggregate: the states it needs, how it is finished from them, and the bytes of a stored state."""

    states: tuple[str, ...]
    finish: Callable[[], Column]
    bytes: float = 8.0


_long = lambda v: v.cast("long")
STATES: dict[str, State] = {
    "c": State(lambda v: F.lit(1).cast("long"), F.sum, 0, True, "+"),
    "n": State(lambda v: F.when(v.isNotNull(), 1).otherwise(0).cast("long"), F.sum, 0, True, "+"),
    "sm": State(lambda v: F.coalesce(v, F.lit(0)).cast("long"), F.sum, 0, True, "+"),
    "sq": State(lambda v: F.coalesce(v.cast("decimal(19,0)") * v.cast("decimal(19,0)"), F.lit(0)).cast("decimal(38,0)"), F.sum, 0, True, "+", "decimal(38,0)"),
    "yes": State(lambda v: F.when(v != 0, 1).otherwise(0).cast("long"), F.sum, 0, True, "+"),
    "mn": State(_long, F.min, None, False, "<"),
    "mx": State(_long, F.max, None, False, ">"),
    "bo": State(_long, F.bit_or, None, False, "|"),
    "hll": State(lambda v: v.cast("long"), lambda s: F.hll_sketch_agg(s, F.lit(12)), None, False, None, "binary"),
}


@dataclass(frozen=True)
class AggSpec:
    """One aggregate: output name and kind; ``columns``: what its states read besides the relation's value."""

    name: str
    kind: str = "count"
    columns: tuple[str, ...] = ()

    def states(self) -> tuple[str, ...]:
        return KINDS[self.kind].states

    def finish(self) -> Column:
        return KINDS[self.kind].finish()

    def state_bytes(self) -> float:
        """Bytes a stored state takes by the reference's reckoning; a bit says that there is no value."""
        return KINDS[self.kind].bytes

    @property
    def invertible(self) -> bool:
        return all(STATES[s].invertible for s in self.states())


def _variance(ddof: int) -> Column:
    """Exact until the last division: (n q - s s) / (n (n - ddof)), in decimals where they hold it."""
    n = F.col("n")
    s, q = F.col("sm").cast("decimal(19,0)"), F.col("sq")
    # n q - s s is split, as 38 digits hold each product of parts: q = a n + b, s = c n + d, and so on by whole division.
    c = F.expr("sm div n").cast("decimal(19,0)")
    d = F.expr("sm - (sm div n) * n").cast("decimal(19,0)")
    about = q - 2 * c * s + c * c * n.cast("decimal(19,0)")  # the squares about c, the mean's whole part
    top = about.cast("double") - d.cast("double") * d.cast("double") / n.cast("double")
    return F.when(n > ddof, F.greatest(F.lit(0.0), top) / (n - ddof))


_any = lambda cond: F.when(F.col("n") > 0, cond)
KINDS: dict[str, Kind] = {
    "count": Kind(("c",), lambda: F.col("c"), 4),
    "count_value": Kind(("n",), lambda: F.col("n"), 4),
    "sum": Kind(("n", "sm"), lambda: _any(F.col("sm")), 4.125),
    "avg": Kind(("n", "sm"), lambda: _any(F.col("sm").cast("double") / F.col("n")), 8),
    "min": Kind(("mn",), lambda: F.col("mn"), 4.125),
    "max": Kind(("mx",), lambda: F.col("mx"), 4.125),
    "bit_or": Kind(("bo",), lambda: F.col("bo"), 4.125),
    "bool_or": Kind(("n", "yes"), lambda: _any(F.col("yes") > 0), 8),
    "bool_and": Kind(("n", "yes"), lambda: _any(F.col("yes") == F.col("n")), 8),
    "var_pop": Kind(("n", "sm", "sq"), lambda: _variance(0), 24),
    "var_samp": Kind(("n", "sm", "sq"), lambda: _variance(1), 24),
    "stddev_pop": Kind(("n", "sm", "sq"), lambda: F.sqrt(_variance(0)), 24),
    "stddev_samp": Kind(("n", "sm", "sq"), lambda: F.sqrt(_variance(1)), 24),
    "approx_distinct": Kind(("hll",), lambda: F.coalesce(F.hll_sketch_estimate("hll"), F.lit(0)), 4096),
}


def define_state(name: str, state: State) -> None:
    """Add a user's mergeable state; a state column of this name goes through every method that can carry it."""
    if name in ("by", "t", "s", "e", "v", "shard", "iv_start", "iv_end"):
        raise ValueError(f"{name!r} names a column of the methods")
    STATES[name] = state


def define_aggregate(name: str, states: tuple[str, ...], finish: Callable[[], Column], size: float = 8.0) -> None:
    """Add a user's aggregate over known states, usable as ``AggSpec(..., kind=name)``."""
    missing = [s for s in states if s not in STATES]
    if missing:
        raise ValueError(f"unknown states {missing}")
    KINDS[name] = Kind(states, finish, size)


def ordered_by(name: str, order: str, value: str, least: bool = True) -> AggSpec:
    """``min_by`` (or ``max_by``) of one column by another, as a state of ordered pairs.  Ties: the least (greatest) value."""
    state = f"{'first' if least else 'last'}_{order}_{value}"
    define_state(state, State(lambda v: F.struct(F.col(order).alias("o"), F.col(value).alias("x")), F.min if least else F.max, None, False, None, "pair"))
    define_aggregate(state, (state,), lambda: F.col(state)["x"])
    return AggSpec(name, state, (order, value))


def needed(aggs: list[AggSpec]) -> list[str]:
    """State columns of some aggregates; the row count is always among them."""
    return [s for s in STATES if s == "c" or any(s in a.states() for a in aggs)]


def lifted(states: list[str], v: str = "v") -> list[Column]:
    return [STATES[s].lift(F.col(v)).alias(s) for s in states]


def merged(states: list[str]) -> list[Column]:
    return [STATES[s].merge(F.col(s)).alias(s) for s in states]


def merged_again(states: list[str]) -> list[Column]:
    """Merges of states that have been merged before: the same, but for sketches, which are then joined."""
    return [(F.hll_union_agg(s) if STATES[s].kind == "binary" else STATES[s].merge(F.col(s))).alias(s) for s in states]


def nothing(states: list[str]) -> list[Column]:
    return [F.lit(STATES[s].empty).cast(STATES[s].kind).alias(s) for s in states]


def filled(states: list[str]) -> list[Column]:
    """States after an outer join: the empty value where there is none."""
    return [(F.coalesce(F.col(s), F.lit(STATES[s].empty)) if STATES[s].empty is not None else F.col(s)).alias(s) for s in states]
