"""Which method for which relation: the reference's advice, turned to the methods at hand."""

from __future__ import annotations

from dataclasses import dataclass

from tempagg.functions.aggregates import STATES, AggSpec, needed
from tempagg.functions.model import IntervalRelation

FEW_INTERVALS = 1000
COVER_LEVELS = 48


@dataclass(frozen=True)
class OrderHints:
    """What the table's owner declares about arrival and memory."""

    sorted: bool = False
    k: int | None = None
    retroactive_bound: int | None = None
    streaming: bool = False
    memory_cheap: bool = True
    faithful: bool = False


@dataclass(frozen=True)
class Stats:
    """Of a relation: distinct intervals, about its boundaries, its ends, and how many rows are open or long-lived."""

    rows: int
    boundaries: int
    first: int
    last: int
    open_share: float
    long_share: float


@dataclass(frozen=True)
class Plan:
    strategy: str
    shards: int
    reason: str
    k: int = 1

    def explain(self) -> str:
        return f"{self.strategy} over {self.shards} shards: {self.reason}"


def stats_of(facts: dict) -> Stats:
    """From what was observed while a relation's rows were written."""
    n = facts["rows"]
    if not n:
        return Stats(0, 0, 0, 0, 0.0, 0.0)
    sizes = facts["sizes"] or []
    span = facts["last"] - facts["first"]
    long = sum(x >= 0.2 * span for x in sizes) / len(sizes) if sizes else 0.0
    return Stats(n, facts["starts"] + facts["ends"], facts["first"], facts["last"], facts["open"] / n, long * (1 - facts["open"] / n))


def collect_stats(rel: IntervalRelation) -> Stats:
    """One pass, which writes the relation's distinct intervals; boundaries by a sketch."""
    from tempagg.plans.strategies import Context

    return stats_of(Context(rel.rows().selectExpr("s", "e", "1L AS c"), ["c"], []).facts)


def plan(cx, aggs: list[AggSpec], hints: OrderHints) -> Plan:
    """For rows on their way into a method.  The statistics come with writing them; where none are needed, none are taken."""
    if not hints.faithful and cx.invertible:
        return choose_strategy(Stats(0, 0, 0, 0, 0.0, 0.0), aggs, hints)
    return choose_strategy(stats_of(cx.facts), aggs, hints, len(cx.cuts) + 1)


def choose_strategy(stats: Stats, aggs: list[AggSpec], hints: OrderHints = OrderHints(), shards: int = 8) -> Plan:
    """A plan and why.  ``hints.faithful``: choose among the reference's own methods only."""
    faithful = hints.faithful
    if not faithful and all(a.invertible for a in aggs):
        return Plan("sweep", shards, "all states can be taken away again: changes combine per boundary before the shuffle")
    if any(STATES[s].op is None for s in needed(aggs)):
        return Plan("cover", shards, "states that only the engine's own functions merge")
    if stats.boundaries <= FEW_INTERVALS and stats.rows <= 100 * FEW_INTERVALS:
        return Plan("list", shards, "very few constant intervals: the list is short")
    if hints.k is not None and 2 * hints.k + 1 <= stats.rows // 100:
        return Plan("ktree", shards, f"{hints.k}-ordered input: the look-back is short beside the relation", hints.k)
    if hints.streaming or hints.retroactive_bound is not None:
        return Plan("sort_ktree", shards, "bounded delay: a stream needs no sort (streaming.instants); rows at rest are sorted, k = 1")
    if hints.sorted:
        return Plan("sort_ktree", shards, "sorted input: k = 1 keeps the tree small")
    if not faithful and max(1, stats.last - stats.first).bit_length() <= COVER_LEVELS:
        return Plan("cover", shards, "mergeable states over a time-line of few levels: no Python, balanced by construction")
    if hints.memory_cheap:
        return Plan("tree", shards, "unsorted input and memory to spare")
    return Plan("sort_ktree", shards, "unsorted input and little memory: sort, then k = 1")
