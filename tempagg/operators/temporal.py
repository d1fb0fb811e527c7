"""Temporal aggregation: one row per constant interval, by any of the methods."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tempagg.functions.aggregates import AggSpec, lifted, merged, needed
from tempagg.functions.model import INF, IntervalRelation
from tempagg.plans import planner
from tempagg.plans import strategies as st
from tempagg.plans.prefix import with_ends
from tempagg.runtime import materialize

STRATEGIES = ("auto", "sweep", "cover", "two_scan", "two_scan_nlj", "list", "list_sql", "tree", "tree_random", "tree_balanced", "ktree", "sort_ktree")


def value_changes(df: DataFrame, by: list[str], cols: list[str]) -> DataFrame:
    """Rows whose ``cols`` differ from those of the interval before, in two levels."""
    w = Window.partitionBy(*by, "shard").orderBy("iv_start")
    now = F.struct(*cols)
    lasts = df.groupBy(*by, "shard").agg(F.max_by(now, "iv_start").alias("_last"))
    over = (Window.partitionBy(*by) if by else Window.partitionBy()).orderBy("shard")
    before = lasts.select(*[F.col(c).alias(f"_{c}") for c in by], F.col("shard").alias("_shard"), F.lag("_last").over(over).alias("_carry"))
    same = F.col("shard") == F.col("_shard")
    for c in by:
        same = same & F.col(c).eqNullSafe(F.col(f"_{c}"))
    out = df.withColumn("_lag", F.lag(now).over(w)).join(before, same).withColumn("_lag", F.coalesce("_lag", "_carry"))
    return out.where(F.col("_lag").isNull() | ~F.col("_lag").eqNullSafe(now)).drop("_lag", "_carry", "_shard", *[f"_{c}" for c in by])


def coalesce_intervals(df: DataFrame, by: list[str], cols: list[str], horizon: int = INF) -> DataFrame:
    """Neighbours of equal value joined; ``df`` tiles the time-line and has a shard column."""
    return with_ends(value_changes(df, by, cols).drop("iv_end"), by, horizon)


def temporal_aggregate(
    rel: IntervalRelation,
    aggs: list[AggSpec],
    by: list[str] | None = None,
    where: Column | None = None,
    strategy: str = "auto",
    merge: str = "boundary",
    empty: str = "keep",
    window: tuple[int, int] | None = None,
    group_boundaries: str = "own",
    shards: int | None = None,
    k: int = 1,
    gc: str = "paper",
    seed: int = 0,
    hints: planner.OrderHints | None = None,
    max_nodes: int | None = None,
    on_violation: str = "raise",
    dead_letters: list | None = None,
) -> DataFrame:
    """by…, iv_start, iv_end and one column per aggregate, over constant intervals that tile the time-line.

    ``merge="boundary"`` cuts wherever a row starts or has ended; ``"value"`` also joins neighbours of equal values.
    ``empty="drop"`` leaves out intervals that no row covers.  ``window`` restricts the time-line; rows outside are not read
    past the filter.  ``group_boundaries="global"`` cuts every group at the boundaries of all.  A row with a null value
    still cuts; rows that fail ``where`` do not.

    ``strategy="auto"`` asks the planner, with ``hints`` on order and memory.  ``shards``: shards of the time-line; by default as
    many as the rows ask for.  ``max_nodes``: the memory of the tree methods, as nodes of a shard's tree.  ``k``, ``on_violation``:
    of the k-ordered tree, which raises where the input proves less ordered, or by "repair" counts such rows all the same, or
    by "replan" turns to a method that needs no order, or by "dead_letter" leaves them out and appends a frame of them to
    ``dead_letters``.
    """
    by = list(rel.by if by is None else by)
    states = needed(aggs)
    lo, hi = window or (0, INF)
    more = tuple(dict.fromkeys(c for a in aggs for c in a.columns if c not in (*by, "s", "e", "v")))
    seq = (rel.seq,) if rel.seq and rel.seq not in by and strategy in ("auto", "ktree") else ()
    rows = rel.rows(by, where, window, extra=tuple(dict.fromkeys((*seq, *more))))
    cx = st.Context(rows.select(*by, "s", "e", *lifted(states), *seq), states, by, lo, hi, shards, max_nodes)
    if strategy == "auto":
        chosen = planner.plan(cx, aggs, hints or planner.OrderHints())
        strategy, k = chosen.strategy, chosen.k
    if group_boundaries == "global" and by:
        out = st.two_scan(cx, intervals=st.global_intervals(cx))
    elif strategy == "sweep":
        out = st.sweep(cx)
    elif strategy == "cover":
        out = st.cover(cx)
    elif strategy in ("two_scan", "two_scan_nlj"):
        out = st.two_scan(cx, "nlj" if strategy.endswith("nlj") else "cell")
    elif strategy == "list":
        # Equal intervals are one row, and a split's rows start close together, so its list is short.
        cx.rows = cx.base.repartitionByRange(cx.wanted_shards(cx.facts["rows"]), "s", "e")
        out = st.by_split(cx, "list")
    elif strategy == "list_sql":
        out = st.list_fold(cx)
    elif strategy in ("tree", "tree_random", "tree_balanced"):
        out = st.by_shard(cx, {"tree": "arrival", "tree_random": "page_random", "tree_balanced": "balanced"}[strategy], seed)
    elif strategy == "ktree":
        if seq:  # arrival order within range-partitioned splits; without ``seq`` a split's rows count as they lie
            kept = materialize(cx.rows, "arrivals")
            n = cx.wanted_shards(kept.count())
            cx.rows = kept.repartitionByRange(n, *seq).sortWithinPartitions(*seq)
        try:
            out = st.by_split(cx, "ktree", k, gc == "tight", "raise" if on_violation == "replan" else on_violation)
            if on_violation == "replan":
                out = materialize(out, "ktree")
        except Exception as e:
            if on_violation != "replan" or "OrderViolation" not in str(e):
                raise
            out = st.sweep(cx) if cx.invertible else st.cover(cx)
        if dead_letters is not None and cx.late is not None:
            dead_letters.append(cx.late.select(*by, "s", "e", *states))
    elif strategy == "sort_ktree":
        out = st.sorted_ktree(cx, k, gc == "tight")
    else:
        raise ValueError(f"unknown strategy {strategy!r}; one of {STRATEGIES}")
    out = out.select(*by, "iv_start", "iv_end", "shard", "c", *[a.finish().alias(f"out_{i}") for i, a in enumerate(aggs)])
    names = [f"out_{i}" for i in range(len(aggs))]
    if merge == "value":
        out = coalesce_intervals(out, by, names, hi)
    if empty == "drop":
        out = out.where("c > 0")
    return out.select(*by, "iv_start", "iv_end", *[F.col(n).alias(a.name) for n, a in zip(names, aggs)])


def scalar_aggregate(df: DataFrame, aggs: list[Column], where: Column | None = None) -> DataFrame:
    """One row over all qualifying rows."""
    return (df if where is None else df.where(where)).agg(*aggs)


def scalar_bundle(df: DataFrame, parts: dict[str, tuple[str, str | None]]) -> DataFrame:
    """Several scalar aggregates in one scan: name -> (aggregate expression, qualification)."""
    return df.agg(*[F.expr(f"{x} FILTER (WHERE {w})" if w else x).alias(n) for n, (x, w) in parts.items()])


def grouped_aggregate(df: DataFrame, by: list[str], aggs: list[Column], where: Column | None = None) -> DataFrame:
    return (df if where is None else df.where(where)).groupBy(*by).agg(*aggs)


def dedupe_rows(rel: IntervalRelation, keys: list[str]) -> IntervalRelation:
    """The relation with rows equal on interval and ``keys`` taken once."""
    from dataclasses import replace

    return replace(rel, df=rel.df.dropDuplicates([rel.start, rel.end, *keys]))


def union_intervals(rows: DataFrame, keys: list[str]) -> DataFrame:
    """keys…, s, e: the intervals of each key joined where they overlap or touch (gaps and islands)."""
    w = Window.partitionBy(*keys).orderBy("s", "e")
    reach = F.max("e").over(w.rowsBetween(Window.unboundedPreceding, -1))
    new = F.when(reach.isNull() | ((reach < INF) & (F.col("s") > F.when(reach < INF, reach + 1))), 1).otherwise(0)
    marked = rows.select(*keys, "s", "e", new.alias("_new")).withColumn("_i", F.sum("_new").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return marked.groupBy(*keys, "_i").agg(F.min("s").alias("s"), F.max("e").alias("e")).drop("_i")


def distinct_count(rel: IntervalRelation, value: str, name: str, by: list[str] | None = None, **options) -> DataFrame:
    """Distinct values at each instant, exactly: each value's intervals are joined first, then rows are counted."""
    by = list(rel.by if by is None else by)
    rows = rel.rows(by, extra=(value,)).where(F.col(value).isNotNull())
    joined = IntervalRelation(union_intervals(rows, [*by, value]), "s", "e", None, by=tuple(by))
    return temporal_aggregate(joined, [AggSpec(name, "count")], by, **options)


def span_aggregate(rel: IntervalRelation, aggs: list[AggSpec], bucket, by: list[str] | None = None, first_of=None, weight: str = "overlap") -> DataFrame:
    """by…, span and aggregates over the rows that overlap each span.

    ``bucket``: instant -> span number, not decreasing.  Open rows reach to the span of the last finite boundary of the
    relation, so every span that some row starts or ends in has all its rows.  ``weight="duration"``: ``avg`` weighs each row by the
    instants it shares with the span and ``sum`` adds value times instants; it needs ``first_of``: span number -> first instant.
    """
    by = list(rel.by if by is None else by)
    states = needed(aggs)
    rows = materialize(rel.rows(by).groupBy(*by, "s", "e").agg(*merged_lifts(states)), "spans")
    end = rows.agg(F.max(F.greatest(F.col("s"), F.when(F.col("e") < INF, F.col("e")).otherwise(F.col("s"))))).first()[0]
    reach = F.least(F.col("e"), F.lit(end if end is not None else 0).cast("long"))
    # A row counts once in each span that it touches.  Equal (first, last) spans are combined before they are spread out.
    ends = rows.withColumns({"e": reach, "a": bucket(F.col("s")).cast("long"), "b": bucket(reach).cast("long")})
    if weight == "overlap":
        few = ends.groupBy(*by, "a", "b").agg(*merged(states))
        wide = few.select(*by, F.explode(F.sequence("a", "b")).alias("span"), *states).groupBy(*by, "span").agg(*merged(states))
        return wide.select(*by, "span", *[a.finish().alias(a.name) for a in aggs])
    if first_of is None or not {a.kind for a in aggs} <= {"sum", "avg", "count"}:
        raise ValueError("weights by duration need first_of, and go with sum, avg and count")
    wide = ends.select(*by, "s", "e", F.explode(F.sequence("a", "b")).alias("span"), *states)
    shared = (F.least(F.col("e"), first_of(F.col("span") + 1) - 1) - F.greatest(F.col("s"), first_of(F.col("span"))) + 1).cast("decimal(19,0)")
    held = [F.sum(F.col(s).cast("decimal(19,0)") * (F.lit(1) if s == "c" else shared)).alias(s) for s in states]
    out = wide.groupBy(*by, "span").agg(*held)
    done = {"count": lambda: F.col("c").cast("long"), "sum": lambda: F.when(F.col("n") > 0, F.col("sm")).cast("decimal(38,0)"), "avg": lambda: F.when(F.col("n") > 0, F.col("sm").cast("double") / F.col("n").cast("double"))}
    return out.select(*by, "span", *[done[a.kind]().alias(a.name) for a in aggs])


def merged_lifts(states: list[str]) -> list[Column]:
    """States lifted from the value ``v`` and merged within a group at once."""
    from tempagg.functions.aggregates import STATES

    return [STATES[s].merge(STATES[s].lift(F.col("v"))).alias(s) for s in states]


def plane_aggregate(rel: IntervalRelation, low: str, high: str, step: int, aggs: list[AggSpec], by: list[str] | None = None, **options) -> DataFrame:
    """by…, cell, iv_start, iv_end, aggregates: a second dimension in cells of ``step``, each with its own time-line.

    A row counts in every cell that its interval [low, high] of the second dimension touches; nulls count in none.
    """
    from dataclasses import replace

    by = list(rel.by if by is None else by)
    cell = lambda c: F.floor(F.col(c) / F.lit(step)).cast("long")
    wide = rel.df.where(F.col(low) <= F.col(high)).withColumn("cell", F.explode(F.sequence(cell(low), cell(high))))
    return temporal_aggregate(replace(rel, df=wide), aggs, [*by, "cell"], **options)
