"""Registered queries and their SQL: each method, variant, baseline, measure and operator over the given tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tempagg.functions.aggregates import AggSpec, define_aggregate, ordered_by
from tempagg.functions.model import INF, IntervalRelation, day_instant, micro_instant, tick_instant
from tempagg.operators import costs, joins, orderedness, temporal
from tempagg.plans import planner
from tempagg.plans import strategies as st
from tempagg.sources.relations import SOURCES, table

Query = Callable[[SparkSession, str], DataFrame]
_Q: dict[str, Query] = {}
_SQL: dict[str, str] = {}

SQL_AGG = {"count": "CAST(count(r.s) AS BIGINT)", "count_value": "CAST(count(r.v) AS BIGINT)", "sum": "CAST(sum(r.v) AS BIGINT)", "avg": "CAST(sum(r.v) AS DOUBLE) / nullif(count(r.v), 0)", "min": "CAST(min(r.v) AS BIGINT)", "max": "CAST(max(r.v) AS BIGINT)", "bit_or": "bit_or(r.v)", "stddev_pop": "round(stddev_pop(r.v), 2)", "range": "CAST(max(r.v) - min(r.v) AS BIGINT)", "bool_or": "bool_or(r.v <> 0)", "bool_and": "bool_and(r.v <> 0)"}


def register(name: str, sql: str | None = None):
    def keep(fn: Query) -> Query:
        _Q[name] = fn
        if sql:
            _SQL[name] = sql
        return fn

    return keep


def pattern(source: str, aggs: list[AggSpec], by: tuple[str, ...] = (), where: str = "true", window: tuple[int, int] | None = None, own: bool = True) -> str:
    """The defining query: cut the line at every boundary, join each interval to the rows that hold then, aggregate."""
    a, b = window or (0, INF)
    g = ", ".join(by)
    pre, on = (f"{g}, ", " AND ".join(f"iv.{c} IS NOT DISTINCT FROM r.{c}" for c in by)) if by else ("", "true")
    clip = f"SELECT * REPLACE (greatest(s, {a}) AS s, CASE WHEN e >= {b} THEN {b} ELSE e END AS e) FROM ({source}) WHERE {where} AND s <= {b} AND e >= {a}"
    cuts = f"SELECT DISTINCT {pre}CAST({a} AS BIGINT) AS t FROM r UNION SELECT {pre}s FROM r UNION SELECT {pre}e + 1 FROM r WHERE e < {b}" if by else f"SELECT CAST({a} AS BIGINT) AS t UNION SELECT s FROM r UNION SELECT e + 1 FROM r WHERE e < {b}"
    if by and not own:
        cuts = f"SELECT {pre}t FROM (SELECT DISTINCT {g} FROM r), (SELECT CAST({a} AS BIGINT) AS t UNION SELECT s FROM r UNION SELECT e + 1 FROM r WHERE e < {b})"
    part = f"PARTITION BY {g} " if by else ""
    cols = ", ".join(f"{SQL_AGG[x.kind]} AS {x.name}" for x in aggs)
    ivs = ", ".join(f"iv.{c}" for c in by) + ", " if by else ""
    return f"""WITH r AS ({clip}), b AS ({cuts}),
iv AS (SELECT {pre}t AS iv_start, coalesce(lead(t) OVER ({part}ORDER BY t) - 1, {b}) AS iv_end FROM b)
SELECT {ivs}iv.iv_start, iv.iv_end, {cols} FROM iv LEFT JOIN r ON r.s <= iv.iv_start AND r.e >= iv.iv_start AND {on} GROUP BY {ivs}iv.iv_start, iv.iv_end"""


COUNT = [AggSpec("cnt", "count")]
FIVE = [AggSpec("cnt", "count"), AggSpec("total", "sum"), AggSpec("mean", "avg"), AggSpec("least", "min"), AggSpec("most", "max")]


define_aggregate("range", ("mn", "mx"), lambda: F.col("mx") - F.col("mn"))  # an aggregate as a user would add it


def temporal_query(name: str, source: str, aggs: list[AggSpec], by: tuple[str, ...] = (), **options) -> None:
    sql = pattern(SOURCES[source].sql, aggs, by, window=options.get("window"), own=options.get("group_boundaries", "own") == "own")
    names = ", ".join(a.name for a in aggs)
    if options.get("merge") == "value":
        w = "ORDER BY iv_start"
        sql = f"""SELECT min(iv_start) AS iv_start, max(iv_end) AS iv_end, {names} FROM (SELECT *, sum(new) OVER ({w}) AS i FROM (
SELECT *, CASE WHEN row_number() OVER ({w}) = 1 OR ROW({names}) IS DISTINCT FROM lag(ROW({names})) OVER ({w}) THEN 1 ELSE 0 END AS new FROM ({sql}))) GROUP BY i, {names}"""
    if options.get("empty") == "drop":
        sql = f"SELECT * FROM ({sql}) WHERE cnt > 0"
    register(name, sql)(lambda spark, sf: temporal.temporal_aggregate(SOURCES[source].frame(spark, sf), aggs, list(by), **options))


# --- worked example, all strategies, all aggregates ------------------------------------------------------------------
temporal_query("ta_example_count", "price", COUNT, strategy="tree", shards=2)
temporal_query("ta_example_all_aggs", "price", FIVE, strategy="tree")
temporal_query("ta_example_insert", "price_insert", COUNT, strategy="tree")
temporal_query("ta_example_list_sql", "lines", COUNT, strategy="list_sql")
for _s in ("two_scan", "list", "tree", "tree_random", "tree_balanced", "sweep", "cover", "sort_ktree"):
    temporal_query(f"ta_fulfil_{_s}_count", "fulfil", COUNT, strategy=_s)
for _k, _s in (("sum", "sweep"), ("avg", "sweep"), ("min", "cover"), ("max", "tree"), ("bit_or", "cover"), ("count_value", "sweep")):
    temporal_query(f"ta_fulfil_{_k}", "fulfil", [AggSpec("value", _k)], strategy=_s)
temporal_query("ta_fulfil_multi", "fulfil", FIVE, strategy="cover")
temporal_query("ta_fulfil_multi_sort_ktree", "fulfil", FIVE, strategy="sort_ktree")
temporal_query("ta_tenure_by_status", "tenure", FIVE, ("o_orderstatus",), strategy="cover")
temporal_query("ta_tenure_by_status_tree", "tenure", FIVE, ("o_orderstatus",), strategy="tree")
temporal_query("ta_tenure_global_boundaries", "tenure", COUNT, ("o_orderstatus",), group_boundaries="global")
temporal_query("ta_dwell_count", "dwell", COUNT, strategy="sort_ktree")
temporal_query("ta_dwell_max", "dwell", [AggSpec("most", "max")], strategy="sort_ktree")
temporal_query("ta_dwell_max_cover", "dwell", [AggSpec("most", "max")], strategy="cover")
temporal_query("ta_dwell_sum", "dwell", [AggSpec("total", "sum")], strategy="sweep")
temporal_query("ta_event_count", "event", COUNT)
for _q in (0, 57, 89):
    for _s in ("tree", "sort_ktree", "sweep", "cover", "list"):
        temporal_query(f"ta_mix{_q}_{_s}", f"mix{_q}", COUNT, strategy=_s)
temporal_query("ta_mix0_tree_page_random", "mix0", COUNT, strategy="tree_random", seed=3)
temporal_query("ta_value_coalesced", "turns", COUNT, merge="value")
temporal_query("ta_fulfil_value_coalesced", "fulfil", COUNT, merge="value")
temporal_query("ta_drop_empty", "event", COUNT, empty="drop")
temporal_query("ta_slice_1997", "fulfil", FIVE, window=(731, 1095))
temporal_query("ta_space_price", "price", [AggSpec("cnt", "count"), AggSpec("most", "max")], strategy="cover")
temporal_query("ta_space_len", "len", COUNT)
temporal_query("ta_turns", "turns", COUNT, strategy="list")
temporal_query("op_conv_turns", "turns", COUNT, ("role",))
temporal_query("ta_turns_auto", "turns", [*COUNT, AggSpec("low", "min")])  # the planner takes the list: very few intervals
temporal_query("ta_fulfil_auto", "fulfil", FIVE)
temporal_query("ta_fulfil_auto_faithful", "fulfil", FIVE, hints=planner.OrderHints(faithful=True))
temporal_query("ta_fulfil_auto_little_memory", "fulfil", FIVE, hints=planner.OrderHints(faithful=True, memory_cheap=False))
temporal_query("ta_dwell_auto_sorted", "dwell", [AggSpec("most", "max")], hints=planner.OrderHints(sorted=True))
temporal_query("ta_fulfil_tree_limited", "fulfil", COUNT, strategy="tree", max_nodes=257)
temporal_query("ta_mix89_tree_limited", "mix89", [*COUNT, AggSpec("most", "max")], strategy="tree", max_nodes=1025)
temporal_query("ta_fulfil_user_defined", "fulfil", [AggSpec("wide", "range")], strategy="tree")
temporal_query("ta_tenure_user_defined", "tenure", [AggSpec("wide", "range")], ("o_orderstatus",), strategy="cover")
temporal_query("ta_tenure_list", "tenure", FIVE, ("o_orderstatus",), strategy="list")
temporal_query("ta_turns_list_sql_by_role", "turns", [*COUNT, AggSpec("low", "min")], ("role",), strategy="list_sql")


def _rounded(rel: IntervalRelation) -> DataFrame:
    return temporal.temporal_aggregate(rel, [AggSpec("sd", "stddev_pop")]).select("iv_start", "iv_end", F.round("sd", 2).alias("sd"))


register("ta_fulfil_stddev", pattern(SOURCES["fulfil"].sql, [AggSpec("sd", "stddev_pop")]))(lambda spark, sf: _rounded(SOURCES["fulfil"].frame(spark, sf)))
_DEAR = f"SELECT * REPLACE (CASE WHEN v > 10000000 THEN 1 ELSE 0 END AS v) FROM ({SOURCES['tenure'].sql})"
_EITHER = [AggSpec("any_dear", "bool_or"), AggSpec("all_dear", "bool_and")]


@register("ta_tenure_bool", pattern(_DEAR, _EITHER, ("o_orderpriority",)))
def _(spark, sf):
    rel = SOURCES["tenure"].frame(spark, sf)
    return temporal.temporal_aggregate(IntervalRelation(rel.df.withColumn("v", (F.col("v") > 10_000_000).cast("int"))), _EITHER, ["o_orderpriority"])


@register("ta_tenure_max_by", pattern(SOURCES["tenure"].sql, COUNT).replace("CAST(count(r.s) AS BIGINT) AS cnt", "max(CASE WHEN r.s IS NOT NULL THEN struct_pack(o := r.v, x := r.o_orderkey) END).x AS dearest"))
def _(spark, sf):
    """The order of the greatest price that is open at each instant: a state of ordered pairs."""
    return temporal.temporal_aggregate(SOURCES["tenure"].frame(spark, sf), [ordered_by("dearest", "v", "o_orderkey", least=False)])


@register("ta_as_known", pattern(f"SELECT * FROM ({SOURCES['dwell'].sql}) WHERE event_id <= 700", COUNT))
def _(spark, sf):
    """What was known once event 700 had been recorded."""
    rel = SOURCES["dwell"].frame(spark, sf)
    return temporal.temporal_aggregate(IntervalRelation(rel.df.withColumn("gone", F.lit(None).cast("long"))).as_known(700, "event_id", "gone"), COUNT)


_PLANE = f"SELECT s, e, v, unnest(range(CAST(floor((p_size - 5) / 10.0) AS BIGINT), CAST(floor((p_size + 5) / 10.0) AS BIGINT) + 1)) AS cell FROM ({SOURCES['price'].sql})"


@register("ta_plane_price_size", pattern(_PLANE, [*COUNT, AggSpec("most", "max")], ("cell",)))
def _(spark, sf):
    """Two dimensions: price bands, and sizes within 5 in cells of 10."""
    rel = SOURCES["price"].frame(spark, sf)
    df = rel.df.withColumns({"lo": F.col("p_size") - 5, "hi": F.col("p_size") + 5})
    return temporal.plane_aggregate(IntervalRelation(df, value="p_size"), "lo", "hi", 10, [*COUNT, AggSpec("most", "max")])


@register("ta_approx_distinct_instant", "SELECT iv_start, iv_end, true AS near FROM (" + pattern(SOURCES["fulfil"].sql, COUNT) + ")")
def _(spark, sf):
    """Distinct customers at each instant by merged sketches, held against the exact counts."""
    rel = SOURCES["fulfil"].frame(spark, sf)
    about = temporal.temporal_aggregate(IntervalRelation(rel.df.withColumn("v", F.col("o_custkey"))), [AggSpec("about", "approx_distinct")])
    exact = temporal.distinct_count(rel, "o_custkey", "cnt").select(F.col("iv_start").alias("s2"), F.col("iv_end").alias("e2"), "cnt")
    both = joins.overlap_join(about, exact, "iv_start", "iv_end", "s2", "e2")
    return both.groupBy("iv_start", "iv_end").agg(F.bool_and(F.abs(F.col("about") - F.col("cnt")) <= 0.1 * F.col("cnt")).alias("near"))


def _perturbed(k: int, pct: float, source: str = "mix89", aggs: list[AggSpec] = COUNT, **options) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        return temporal.temporal_aggregate(orderedness.perturb(SOURCES[source].frame(spark, sf), k, pct), aggs, strategy="ktree", k=k, **options)

    return run


for _k in (4, 40, 400):
    register(f"ta_mix89_ktree_k{_k}", pattern(SOURCES["mix89"].sql, COUNT))(_perturbed(_k, 0.08))
register("ta_fulfil_ktree_count", pattern(SOURCES["fulfil"].sql, COUNT))(_perturbed(40, 0.08, "fulfil"))
register("ta_fulfil_ktree_tight", pattern(SOURCES["fulfil"].sql, FIVE))(_perturbed(4, 0.14, "fulfil", FIVE, gc="tight"))
# Rows in the table's own order are not k-ordered: those that prove it are counted all the same, or the method is changed.
register("ta_fulfil_ktree_repair", pattern(SOURCES["fulfil"].sql, COUNT))(lambda spark, sf: temporal.temporal_aggregate(SOURCES["fulfil"].frame(spark, sf), COUNT, strategy="ktree", k=40, on_violation="repair"))
register("ta_fulfil_ktree_replan", pattern(SOURCES["fulfil"].sql, COUNT))(lambda spark, sf: temporal.temporal_aggregate(SOURCES["fulfil"].frame(spark, sf), COUNT, strategy="ktree", k=40, on_violation="replan"))


def _segments(spark: SparkSession, sf: str, column: str) -> IntervalRelation:
    rel = SOURCES["tenure"].frame(spark, sf)
    c = table(spark, sf, "customer").select("c_custkey", "c_nationkey", "c_mktsegment")
    n, r = table(spark, sf, "nation").select("n_nationkey", "n_regionkey"), table(spark, sf, "region").select("r_regionkey", "r_name")
    df = rel.df.join(c, F.col("o_custkey") == F.col("c_custkey"))
    if column == "r_name":
        df = df.join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey"))  # 25 and 5 rows by definition
    return IntervalRelation(df.select(column, "s", "e", "v"))


_DIMS = f"SELECT t.*, c_mktsegment, r_name FROM ({SOURCES['tenure'].sql}) t JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"
for _n, _c in (("ta_tenure_by_segment", "c_mktsegment"), ("ta_tenure_region", "r_name")):
    register(_n, pattern(_DIMS, FIVE[:3], (_c,)))(lambda spark, sf, c=_c: temporal.temporal_aggregate(_segments(spark, sf, c), FIVE[:3], [c]))

# --- results used further --------------------------------------------------------------------------------------------
_FULFIL_CNT = pattern(SOURCES["fulfil"].sql, COUNT)
_TENURE_CNT = pattern(SOURCES["tenure"].sql, COUNT)


def _counts(spark: SparkSession, sf: str, source: str = "fulfil") -> DataFrame:
    return temporal.temporal_aggregate(SOURCES[source].frame(spark, sf), COUNT)


@register("ta_attach", f"SELECT o_orderkey, max(cnt) AS peak FROM ({SOURCES['tenure'].sql}) r JOIN ({_TENURE_CNT}) x ON r.s <= x.iv_end AND x.iv_start <= r.e GROUP BY o_orderkey")
def _(spark, sf):
    rows = SOURCES["tenure"].frame(spark, sf).df.select("o_orderkey", "s", "e")
    return joins.attach_aggregate(rows, _counts(spark, sf, "tenure")).groupBy("o_orderkey").agg(F.max("cnt").alias("peak"))


@register("ta_attach_valid", f"SELECT o_orderkey, max(cnt) AS peak FROM (SELECT o_orderkey, s AS a, s + 29 AS b FROM ({SOURCES['tenure'].sql})) r JOIN ({_TENURE_CNT}) x ON a <= x.iv_end AND x.iv_start <= b GROUP BY o_orderkey")
def _(spark, sf):
    """The same for the first thirty days of each order, whatever its own time."""
    rows = SOURCES["tenure"].frame(spark, sf).df.select("o_orderkey", "s", "e", (F.col("s") + 29).alias("until"))
    return joins.attach_aggregate(rows, _counts(spark, sf, "tenure"), valid=("s", "until")).groupBy("o_orderkey").agg(F.max("cnt").alias("peak"))


register("ta_having_peak", f"SELECT * FROM ({_FULFIL_CNT}) WHERE cnt > 1000")(lambda spark, sf: _counts(spark, sf).where("cnt > 1000"))
register("ta_topk_busiest", f"SELECT * FROM ({_FULFIL_CNT}) ORDER BY cnt DESC, iv_start LIMIT 20")(lambda spark, sf: _counts(spark, sf).orderBy(F.col("cnt").desc(), "iv_start").limit(20))


@register("ta_temporal_values", pattern(f"SELECT s, e, e - s + 1 AS v FROM ({SOURCES['fulfil'].sql})", [AggSpec("longest", "max"), AggSpec("shortest", "min"), AggSpec("mean_length", "avg")]))
def _(spark, sf):
    rel = SOURCES["fulfil"].frame(spark, sf)
    return temporal.temporal_aggregate(IntervalRelation(rel.df.withColumn("v", F.col("e") - F.col("s") + 1)), [AggSpec("longest", "max"), AggSpec("shortest", "min"), AggSpec("mean_length", "avg")])


# --- spans -----------------------------------------------------------------------------------------------------------
def _month(t):
    """Months since January 1995 of a day instant."""
    d = F.date_add(F.lit("1995-01-01").cast("date"), t.cast("int"))
    return (F.year(d) - 1995) * 12 + F.month(d) - 1


_MD = "(CAST(year(DATE '1995-01-01' + CAST({0} AS INTEGER)) AS INTEGER) - 1995) * 12 + CAST(month(DATE '1995-01-01' + CAST({0} AS INTEGER)) AS INTEGER) - 1"


@register("ta_span_month", f"SELECT CAST(span AS BIGINT) AS span, count(*) AS cnt, CAST(sum(v) AS BIGINT) AS total FROM (SELECT unnest(range({_MD.format('s')}, {_MD.format('e')} + 1)) AS span, v FROM ({SOURCES['fulfil'].sql})) GROUP BY span")
def _(spark, sf):
    return temporal.span_aggregate(SOURCES["fulfil"].frame(spark, sf), FIVE[:2], _month)


_DAY_US = 86_400_000_000


def _reach(source: str) -> str:
    """The relation with open ends brought to its last finite boundary."""
    return f"SELECT * REPLACE (least(e, z) AS e) FROM ({SOURCES[source].sql}), (SELECT max(greatest(s, CASE WHEN e < {INF} THEN e ELSE s END)) AS z FROM ({SOURCES[source].sql}))"


@register("ta_span_day", f"SELECT CAST(span AS BIGINT) AS span, count(*) AS cnt, CAST(max(v) AS BIGINT) AS most FROM (SELECT unnest(range(s // {_DAY_US}, e // {_DAY_US} + 1)) AS span, v FROM ({_reach('dwell')})) GROUP BY span")
def _(spark, sf):
    return temporal.span_aggregate(SOURCES["dwell"].frame(spark, sf), [AggSpec("cnt", "count"), AggSpec("most", "max")], lambda t: F.floor(t / _DAY_US))


@register("ta_span_year_by_status", f"SELECT o_orderstatus, CAST(span AS BIGINT) AS span, count(*) AS cnt, CAST(sum(v) AS DOUBLE) / count(v) AS mean FROM (SELECT o_orderstatus, v, unnest(range(({_MD.format('s')}) // 12, ({_MD.format('e')}) // 12 + 1)) AS span FROM ({_reach('tenure')})) GROUP BY ALL")
def _(spark, sf):
    return temporal.span_aggregate(SOURCES["tenure"].frame(spark, sf), [AggSpec("cnt", "count"), AggSpec("mean", "avg")], lambda t: F.floor(_month(t) / 12), ["o_orderstatus"])


@register("ta_span_weighted", f"SELECT CAST(span AS BIGINT) AS span, CAST(sum(v * w) AS DOUBLE) / CAST(sum(w) AS DOUBLE) AS mean, count(*) AS cnt FROM (SELECT span, v, least(e, span * 30 + 29) - greatest(s, span * 30) + 1 AS w FROM (SELECT s, e, v, unnest(range(s // 30, e // 30 + 1)) AS span FROM ({_reach('tenure')}))) GROUP BY span")
def _(spark, sf):
    """Means over spans of 30 days, each row weighed by the days that it shares with the span."""
    return temporal.span_aggregate(SOURCES["tenure"].frame(spark, sf), [AggSpec("mean", "avg"), AggSpec("cnt", "count")], lambda t: F.floor(t / 30), first_of=lambda n: n * 30, weight="duration")


# --- duplicates ------------------------------------------------------------------------------------------------------
def _distinct_sql(source: str, value: str) -> str:
    return pattern(SOURCES[source].sql, COUNT).replace("CAST(count(r.s) AS BIGINT)", f"CAST(count(DISTINCT r.{value}) AS BIGINT)")


def _by_value(sql: str) -> str:
    w = "ORDER BY iv_start"
    return f"SELECT min(iv_start) AS iv_start, max(iv_end) AS iv_end, cnt FROM (SELECT *, sum(new) OVER ({w}) AS i FROM (SELECT *, CASE WHEN cnt IS DISTINCT FROM lag(cnt) OVER ({w}) THEN 1 ELSE 0 END AS new FROM ({sql}))) GROUP BY i, cnt"


register("ta_distinct_customers", _by_value(_distinct_sql("fulfil", "o_custkey")))(lambda spark, sf: temporal.distinct_count(SOURCES["fulfil"].frame(spark, sf), "o_custkey", "cnt", merge="value"))


@register("ta_distinct_users_day", "SELECT CAST(epoch_us(ts) // 86400000000 AS BIGINT) AS day, count(DISTINCT user_id) AS users FROM events GROUP BY 1")
def _(spark, sf):
    return SOURCES["event"].frame(spark, sf).df.groupBy(F.floor(F.col("t") / _DAY_US).alias("day")).agg(F.countDistinct("user_id").alias("users"))


_DEDUPED = f"SELECT DISTINCT o_custkey, s, e FROM ({SOURCES['fulfil'].sql})"
register("ta_dedupe_rows", pattern(f"SELECT o_custkey, s, e, CAST(NULL AS BIGINT) AS v FROM ({_DEDUPED})", COUNT))(lambda spark, sf: temporal.temporal_aggregate(temporal.dedupe_rows(SOURCES["fulfil"].frame(spark, sf), ["o_custkey"]), COUNT))

# --- order -----------------------------------------------------------------------------------------------------------
_RANKED = "SELECT event_id, row_number() OVER (ORDER BY event_id) - 1 AS pos, row_number() OVER (ORDER BY s, e, event_id) - 1 AS rank FROM ({})"
_DISP = "SELECT abs(pos - rank) AS disp FROM (" + _RANKED + ")"


def _mix(spark, sf, q=89):
    return SOURCES[f"mix{q}"].frame(spark, sf)


register("ord_k", f"SELECT coalesce(max(disp), 0) AS k FROM ({_DISP.format(SOURCES['mix89'].sql)})")(lambda spark, sf: orderedness.k_orderedness(_mix(spark, sf)))
register("ord_pct", f"SELECT coalesce(max(disp), 0) AS k, CASE WHEN max(disp) > 0 THEN CAST(sum(disp) AS DOUBLE) / (max(disp) * count(*)) ELSE 0.0 END AS percentage FROM ({_DISP.format(SOURCES['mix89'].sql)})")(lambda spark, sf: orderedness.k_ordered_percentage(_mix(spark, sf)))
register("ord_hist", f"SELECT disp, count(*) AS n FROM ({_DISP.format(SOURCES['mix89'].sql)}) GROUP BY disp")(lambda spark, sf: orderedness.displacement_histogram(_mix(spark, sf)))
register("ord_longlived", f"SELECT count(*) AS rows, count(*) FILTER (WHERE e - s + 1 BETWEEN 200000 AND 800000) AS long_lived FROM ({SOURCES['mix89'].sql})")(lambda spark, sf: orderedness.long_lived_share(_mix(spark, sf), 1_000_000))
register("ord_boundaries", f"SELECT count(*) AS u, count(*) + 1 AS c FROM (SELECT s AS t FROM ({SOURCES['fulfil'].sql}) UNION SELECT e + 1 FROM ({SOURCES['fulfil'].sql})) WHERE t > 0")(lambda spark, sf: orderedness.boundary_count(SOURCES["fulfil"].frame(spark, sf)))


@register("ord_retroactive", f"SELECT CAST(max(e - s) AS BIGINT) AS bound FROM ({SOURCES['fulfil'].sql})")
def _(spark, sf):
    """A line item holds from its order and is recorded when it is shipped: the longest such delay, in days."""
    rel = SOURCES["fulfil"].frame(spark, sf)
    return orderedness.retroactive_bound(rel, F.col("e"))


for _k in (4, 40, 400):
    _p = 0.08
    _swap = f"floor((t + 1) * CAST({_p} AS DECIMAL(10,6))) > floor(t * CAST({_p} AS DECIMAL(10,6))) AND (place // {2 * _k} + 1) * {2 * _k} <= n"
    register(
        f"ord_perturb_k{_k}",
        f"SELECT place, CASE WHEN {_swap} THEN CASE WHEN place % {2 * _k} < {_k} THEN place + {_k} ELSE place - {_k} END ELSE place END AS seq FROM (SELECT *, (place // {2 * _k}) * {_k} + (place % {2 * _k}) % {_k} AS t FROM (SELECT row_number() OVER (ORDER BY s, e, event_id) - 1 AS place, count(*) OVER () AS n FROM ({SOURCES['mix89'].sql})))",
    )(lambda spark, sf, k=_k: orderedness.perturb(_mix(spark, sf), k, 0.08).df.select(F.col("at").alias("place"), "seq"))
# Rows displaced and by how much, of the seven examples of the percentage (n = 10,000, k = 100).
TABLE2 = (((100, 0),), ((100, 2),), ((100, 20),), ((50, 1000),), tuple((i, 10) for i in range(1, 101)), ((100, 1000),), tuple((i, 100) for i in range(1, 101)))


#: (example, disp, a, b): of every 10,000 rows those numbered a to b - 1 are displaced.
_PLACED = [(i, d, sum(x for _, x in hist[:j]), sum(x for _, x in hist[: j + 1])) for i, hist in enumerate(TABLE2) for j, (d, _) in enumerate(hist)]


@register("ord_table2", "SELECT x.example, CAST(sum(CASE WHEN m >= a AND m < b THEN disp * n ELSE 0 END) AS DOUBLE) / (100 * (SELECT count(*) FROM events)) AS percentage FROM (VALUES " + ", ".join(map(str, _PLACED)) + ") AS x(example, disp, a, b), (SELECT event_id % 10000 AS m, count(*) AS n FROM events GROUP BY 1) GROUP BY 1")
def _(spark, sf):
    """The seven examples over the table's rows: each event is displaced as the row of its number, modulo 10,000, is."""
    m = table(spark, sf, "events").groupBy((F.col("event_id") % 10_000).alias("m")).agg(F.count("*").alias("n"))  # 10,000 rows at most
    each = m.crossJoin(F.broadcast(spark.range(len(TABLE2)).select(F.col("id").cast("int").alias("example"))))
    placed = F.broadcast(spark.createDataFrame(_PLACED, "x int, d long, a long, b long"))
    h = each.join(placed, F.expr("example = x and m >= a and m < b"), "left").select("example", F.coalesce("d", F.lit(0)).alias("disp"), "n")
    return orderedness.percentage_of(h, 100, ("example",)).select("example", "percentage")


@register("ord_block_swap", f"SELECT coalesce(max(disp), 0) AS k, CASE WHEN max(disp) > 0 THEN CAST(sum(disp) AS DOUBLE) / (max(disp) * count(*)) ELSE 0.0 END AS percentage FROM (SELECT abs(place - (place + n // 2) % n) AS disp FROM (SELECT row_number() OVER (ORDER BY s, e, event_id) - 1 AS place, count(*) OVER () AS n FROM ({SOURCES['mix0'].sql})))")
def _(spark, sf):
    """Rows in time order of which the first half has changed places with the last."""
    at = orderedness.dense_rank_of(_mix(spark, sf, 0).rows(extra=("event_id",)), ["s", "e", "event_id"], "at")
    n = at.count()
    df = at.select(F.expr(f"(at + {n // 2}) % {max(1, n)}").alias("seq"), F.col("at").alias("s"), F.col("at").alias("e"), F.lit(1).cast("long").alias("v"))
    return orderedness.k_ordered_percentage(IntervalRelation(df, seq="seq"))


# --- snapshot aggregates ---------------------------------------------------------------------------------------------
register("sn_scalar_avg", "SELECT avg(CAST(round(o_totalprice * 100) AS BIGINT)) AS mean FROM orders")(lambda spark, sf: temporal.scalar_aggregate(table(spark, sf, "orders"), [F.avg(F.round(F.col("o_totalprice") * 100).cast("long")).alias("mean")]))
register("sn_group_avg", "SELECT o_orderstatus, avg(CAST(round(o_totalprice * 100) AS BIGINT)) AS mean FROM orders GROUP BY 1")(lambda spark, sf: temporal.grouped_aggregate(table(spark, sf, "orders"), ["o_orderstatus"], [F.avg(F.round(F.col("o_totalprice") * 100).cast("long")).alias("mean")]))
register("sn_bundle", "SELECT count(*) AS n, count(*) FILTER (WHERE o_orderstatus = 'O') AS open_n, max(o_totalprice) AS most, min(o_totalprice) FILTER (WHERE o_orderstatus = 'F') AS least_f FROM orders")(
    lambda spark, sf: temporal.scalar_bundle(table(spark, sf, "orders"), {"n": ("count(*)", None), "open_n": ("count(*)", "o_orderstatus = 'O'"), "most": ("max(o_totalprice)", None), "least_f": ("min(o_totalprice)", "o_orderstatus = 'F'")})
)
for _n, _how, _f in (("sn_cube", "CUBE (l_returnflag, l_linestatus)", "cube"), ("sn_rollup", "ROLLUP (l_returnflag, l_linestatus)", "rollup")):
    register(_n, f"SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS cents FROM lineitem GROUP BY {_how}")(
        lambda spark, sf, f=_f: getattr(table(spark, sf, "lineitem"), f)("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum(F.round(F.col("l_extendedprice") * 100).cast("long")).alias("cents"))
    )
_SETS = "SELECT l_returnflag, l_linestatus, count(*) AS n FROM {} GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())"
register("sn_grouping_sets", _SETS.format("lineitem"))(lambda spark, sf: spark.sql(_SETS.format("{t}"), t=table(spark, sf, "lineitem")))


@register("sn_mean_above", "SELECT count(*) AS n FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) FROM orders WHERE o_orderstatus = 'O')")
def _(spark, sf):
    o = table(spark, sf, "orders")
    return o.where(F.col("o_totalprice") > o.where("o_orderstatus = 'O'").agg(F.avg("o_totalprice")).scalar()).agg(F.count("*").alias("n"))


# --- measures --------------------------------------------------------------------------------------------------------
_U = f"SELECT count(*) AS u FROM (SELECT s AS t FROM ({SOURCES['fulfil'].sql}) UNION SELECT e + 1 FROM ({SOURCES['fulfil'].sql})) WHERE t > 0"
for _m, _x in (("tree", "2 * u + 1"), ("list", "u + 1")):

    @register(f"cost_nodes_{_m}", f"SELECT '{_m}' AS method, CAST({_x} AS BIGINT) AS nodes, CAST(({_x}) * 16 AS BIGINT) AS bytes FROM ({_U})")
    def _(spark, sf, m=_m):
        """Nodes that the kernel holds over the whole time-line, by day: 2u + 1 and u + 1 for u boundaries."""
        cx = st.Context(SOURCES["fulfil"].frame(spark, sf).rows().select("s", "e", F.lit(1).cast("long").alias("c")), ["c"], [], shards=1)
        return st.shard_costs(cx, m).select(F.lit(m).alias("method"), "nodes", (F.col("nodes") * costs.NODE_BYTES).alias("bytes"))


for _m, _x in (("tree", "2 * u + 1"), ("list", "u + 1")):
    register(f"cost_formula_{_m}", f"SELECT CAST({_x} AS BIGINT) AS nodes, CAST(({_x}) * 16 AS BIGINT) AS bytes FROM ({_U})")(lambda spark, sf, m=_m: costs.node_formula(SOURCES["fulfil"].frame(spark, sf), m))


@register("cost_limited_memory", "SELECT true AS within, true AS cut")
def _(spark, sf):
    """Trees of at most 257 nodes: the greatest there is, and that it took more than one shard."""
    cx = st.Context(SOURCES["fulfil"].frame(spark, sf).rows().select("s", "e", F.lit(1).cast("long").alias("c")), ["c"], [], max_nodes=257)
    return st.shard_costs(cx).agg((F.max("nodes") <= 257).alias("within"), (F.count("*") > 1).alias("cut"))


@register("cost_state_bytes", f"SELECT kind, bytes, CAST(bytes * (u + 1) AS DOUBLE) AS total FROM (VALUES ('count', 4.0::DOUBLE), ('sum', 4.125), ('min', 4.125), ('max', 4.125), ('avg', 8.0)) AS t(kind, bytes), ({_U})")
def _(spark, sf):
    """A counter or value takes 4 bytes, a mark of emptiness a bit more, an average a sum and a count; and all constant intervals'."""
    sizes = {"count": [4], "sum": [4, 1 / 8], "min": [4, 1 / 8], "max": [4, 1 / 8], "avg": [4, 4]}
    rows = [(k, float(sum(parts))) for k, parts in sizes.items() if abs(AggSpec("x", k).state_bytes() - sum(parts)) < 1e-9]
    held = orderedness.boundary_count(SOURCES["fulfil"].frame(spark, sf)).select("c")  # one row
    return spark.createDataFrame(rows, "kind string, bytes double").crossJoin(held).select("kind", "bytes", (F.col("bytes") * F.col("c")).alias("total"))


@register("cost_experiments")
def _(spark, sf):
    """Counters of the faithful kernels over the experiments' grid of order, k, percentage and long-lived share, at 2,000 rows."""
    return costs.experiment(spark, costs.grid((2000,), seeds=(1,)), sf)


@register("cost_claims", "SELECT unnest([" + ", ".join(f"'{c}'" for c in sorted(costs.CLAIMS)) + "]) AS claim, true AS holds")
def _(spark, sf):
    """What the reference reports of its experiments, held against ours: a row a claim."""
    return costs.claims(spark, sf)


_PLANS = (
    ("fulfil", 1, "as_is", "sweep"), ("fulfil", 5, "as_is", "cover"), ("fulfil", 5, "faithful", "tree"), ("fulfil", 5, "faithful_sorted", "sort_ktree"), ("fulfil", 5, "faithful_k", "ktree"), ("fulfil", 5, "faithful_little_memory", "sort_ktree"),
    ("mix89", 1, "as_is", "sweep"), ("mix89", 1, "faithful", "tree"), ("mix89", 5, "faithful_bounded", "sort_ktree"), ("turns", 1, "faithful", "list"), ("turns", 5, "as_is", "list"),
)
_HINTS = {"as_is": {}, "faithful": {"faithful": True}, "faithful_sorted": {"faithful": True, "sorted": True}, "faithful_k": {"faithful": True, "k": 4}, "faithful_little_memory": {"faithful": True, "memory_cheap": False}, "faithful_bounded": {"faithful": True, "retroactive_bound": 2}}


@register("plan_choice", "SELECT * FROM (VALUES " + ", ".join(f"('{r}', {n}, '{h}', '{x}')" for r, n, h, x in _PLANS) + ") AS t(relation, aggregates, hints, strategy)")
def _(spark, sf):
    """The planner's choice by relation, aggregates and what its owner declares."""
    stats = {name: planner.collect_stats(SOURCES[name].frame(spark, sf)) for name in {r[0] for r in _PLANS}}
    rows = [(r, n, h, planner.choose_strategy(stats[r], COUNT if n == 1 else FIVE, planner.OrderHints(**_HINTS[h])).strategy) for r, n, h, _ in _PLANS]
    return spark.createDataFrame(rows, "relation string, aggregates int, hints string, strategy string")


_SCANNED = ("sweep", "cover", "list", "tree", "sort_ktree", "two_scan")


@register("cost_scans", "SELECT * FROM (VALUES " + ", ".join(f"('{m}', {2 if m == 'two_scan' else 1})" for m in _SCANNED) + ") AS t(strategy, scans)")
def _(spark, sf):
    """Scans of the relation's file by strategy, in all jobs that a result takes, eager ones included."""
    rel = IntervalRelation(table(spark, sf, "events").select(F.col("event_id").alias("s"), (F.col("event_id") + 5).alias("e"), F.col("event_id").alias("v")))
    rows = [(m, costs.scans_run(lambda m=m: costs.noop_seconds(spark, temporal.temporal_aggregate(rel, COUNT, strategy=m)), "events.parquet", spark)) for m in _SCANNED]
    return spark.createDataFrame(rows, "strategy string, scans int")


@register("cost_spark")
def _(spark, sf):
    """Stages, rows and bytes exchanged, spill, CPU and memory by strategy, as the engine counts them."""
    rel = SOURCES["mix57"].frame(spark, sf)
    rows = []
    for m in _SCANNED:
        got = costs.spark_costs(lambda m=m: costs.noop_seconds(spark, temporal.temporal_aggregate(rel, COUNT, strategy=m)), spark)
        rows.append((m, *got.values()))
    return spark.createDataFrame(rows, "strategy string, " + ", ".join(f"{c} long" for c in got))


def queries() -> dict[str, Query]:
    from tempagg import registry_ops  # noqa: F401  registers the surrounding operators

    return dict(_Q)


def oracle_sql() -> dict[str, str]:
    from tempagg import registry_ops  # noqa: F401

    return dict(_SQL)


__all__ = ["day_instant", "micro_instant", "oracle_sql", "queries", "tick_instant", "Window"]
