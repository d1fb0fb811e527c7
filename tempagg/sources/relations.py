"""Interval relations over the given tables, each as a frame and as SQL text of the same rows."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tempagg.functions.model import INF, IntervalRelation, day_instant, micro_instant, tick_instant
from tempagg.runtime import materialize


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


@dataclass(frozen=True)
class Source:
    frame: Callable[[SparkSession, str], IntervalRelation]
    sql: str


def _cents(c: str):
    return F.round(F.col(c) * 100).cast("long")


def _day(c: str) -> str:
    return f"CAST(date_diff('day', DATE '1995-01-01', CAST({c} AS DATE)) AS BIGINT)"


def fulfil(spark: SparkSession, sf: str) -> IntervalRelation:
    """Line items from order to shipment, in days; those shipped before they were ordered are left out."""
    li = table(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", "l_returnflag", "l_linestatus", "l_shipdate", "l_extendedprice", "l_quantity")
    o = table(spark, sf, "orders").select("o_orderkey", "o_orderdate", "o_custkey", "o_orderstatus")
    df = li.join(o, F.col("l_orderkey") == F.col("o_orderkey")).where("l_shipdate >= o_orderdate")
    return IntervalRelation(df.select("l_returnflag", "o_custkey", "o_orderstatus", day_instant(F.col("o_orderdate")).alias("s"), day_instant(F.col("l_shipdate")).alias("e"), _cents("l_extendedprice").alias("v"), F.xxhash64("l_orderkey", "l_linenumber", "l_shipdate").alias("seq")), seq="seq")


FULFIL = f"""SELECT l_returnflag, o_custkey, o_orderstatus, {_day("o_orderdate")} AS s, {_day("l_shipdate")} AS e, CAST(round(l_extendedprice * 100) AS BIGINT) AS v
FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_shipdate >= o_orderdate"""


def tenure(spark: SparkSession, sf: str) -> IntervalRelation:
    """Each order until its customer's next, in days; the last one has no end."""
    o = table(spark, sf, "orders").select("o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority", _cents("o_totalprice").alias("v"), day_instant(F.col("o_orderdate")).alias("s"))
    w = Window.partitionBy("o_custkey").orderBy("s", "o_orderkey")
    df = o.withColumn("e", F.coalesce(F.lead("s").over(w) - 1, F.lit(INF))).where("s <= e")
    return IntervalRelation(df, seq="o_orderkey")


TENURE = f"""SELECT * FROM (SELECT o_orderkey, o_custkey, o_orderstatus, o_orderpriority, CAST(round(o_totalprice * 100) AS BIGINT) AS v, {_day("o_orderdate")} AS s,
  coalesce(lead({_day("o_orderdate")}) OVER (PARTITION BY o_custkey ORDER BY {_day("o_orderdate")}, o_orderkey) - 1, {INF}) AS e FROM orders) WHERE s <= e"""


def dwell(spark: SparkSession, sf: str) -> IntervalRelation:
    """Each event until its user's next, in microseconds; the last one has no end."""
    ev = table(spark, sf, "events").select("event_id", "user_id", "event_type", _cents("value").alias("v"), micro_instant(F.col("ts")).alias("s"))
    w = Window.partitionBy("user_id").orderBy("s", "event_id")
    return IntervalRelation(ev.withColumn("e", F.coalesce(F.lead("s").over(w) - 1, F.lit(INF))).where("s <= e"), seq="event_id")


DWELL = f"""SELECT * FROM (SELECT event_id, user_id, event_type, CAST(round(value * 100) AS BIGINT) AS v, epoch_us(ts) AS s,
  coalesce(lead(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) - 1, {INF}) AS e FROM events) WHERE s <= e"""


def happenings(spark: SparkSession, sf: str) -> IntervalRelation:
    """Events at their instants."""
    return IntervalRelation.events(table(spark, sf, "events").select("event_id", "event_type", "user_id", _cents("value").alias("v"), micro_instant(F.col("ts")).alias("t")), "t", seq="event_id")


HAPPENINGS = "SELECT event_id, event_type, user_id, CAST(round(value * 100) AS BIGINT) AS v, epoch_us(ts) AS s, epoch_us(ts) AS e FROM events"
LIFESPAN = 1_000_000


def mixture(q: int) -> Callable[[SparkSession, str], IntervalRelation]:
    """Events over a lifespan of a million ticks, of which ``q`` in a hundred are drawn long-lived; the over-long go."""

    def frame(spark: SparkSession, sf: str) -> IntervalRelation:
        ev = table(spark, sf, "events").select("event_id", tick_instant(F.col("ts")).alias("s"), F.get_json_object("props", "$.k").cast("int").alias("k"), _cents("value").alias("v"))
        size = F.when(F.col("k") < q, 200_000 + F.col("event_id") * 7919 % 600_001).otherwise(1 + F.col("event_id") * 7919 % 1000)
        return IntervalRelation(ev.withColumn("e", F.col("s") + size - 1).where(F.col("e") < LIFESPAN), seq="event_id")

    return frame


def mixture_sql(q: int) -> str:
    return f"""SELECT * FROM (SELECT *, s + CASE WHEN k < {q} THEN 200000 + event_id * 7919 % 600001 ELSE 1 + event_id * 7919 % 1000 END - 1 AS e FROM (
  SELECT event_id, (epoch_us(ts) - epoch_us(TIMESTAMP '2024-01-01')) // 2592000 AS s, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k,
  CAST(round(value * 100) AS BIGINT) AS v FROM events)) WHERE e < {LIFESPAN}"""


def drawn(spark: SparkSession, sf: str, n: int) -> DataFrame:
    """id, at: n line items, those of least hash in the whole table, numbered; all of them if they are fewer."""
    ids = table(spark, sf, "lineitem").select(F.xxhash64("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice").alias("id")).orderBy("id").limit(n)
    return materialize(ids.select("id", (F.row_number().over(Window.orderBy("id")) - 1).alias("at")), "drawn")


def synth(spark: SparkSession, n: int, long_lived: float, seed: int = 1, ids: DataFrame | None = None) -> IntervalRelation:
    """Exactly n rows of the experiments' law: short lengths 1 to 1000, long ones 20 to 80 % of the lifespan, uniform.

    A drawn row that would run past the lifespan is drawn again; here the start is drawn from those that fit, which is the
    same law given the length class is kept.  ``ids``: numbered rows of a table (:func:`drawn`), whose hashes the draws are made
    from, in place of the numbers 0 to n - 1.
    """
    u = lambda i: F.pmod(F.xxhash64(F.lit(seed), F.lit(i), F.col("id")), F.lit(1 << 40)) / float(1 << 40)
    is_long = u(0) < long_lived
    # Acceptance falls with length: P(length | fits) is proportional to lifespan - length + 1; inverted in closed form.
    a, b = F.when(is_long, 200_000.0).otherwise(1.0), F.when(is_long, 800_000.0).otherwise(1000.0)
    top = float(LIFESPAN + 1)
    x = (top - a) * (top - a) - u(1) * ((top - a) * (top - a) - (top - b) * (top - b))
    size = F.greatest(F.lit(1), F.floor(top - F.sqrt(x))).cast("long")
    df = (spark.range(n) if ids is None else ids.where(F.col("at") < n).select("id")).withColumn("_size", size).withColumn("s", F.floor(u(2) * (LIFESPAN - F.col("_size") + 1)).cast("long")).withColumn("e", F.col("s") + F.col("_size") - 1)
    return IntervalRelation(df.select(F.col("id").alias("seq"), "s", "e", F.pmod(F.xxhash64(F.lit(seed), F.lit(9), "id"), F.lit(100_000)).alias("v")), seq="seq")


def price(spark: SparkSession, sf: str) -> IntervalRelation:
    """Price bands of parts, in cents: one dimension of space."""
    p = table(spark, sf, "part").select("p_partkey", "p_brand", "p_size", F.round(F.col("p_retailprice") * 90).cast("long").alias("s"), F.round(F.col("p_retailprice") * 110).cast("long").alias("e"))
    return IntervalRelation(p, value="p_size", seq="p_partkey")


def price_insert(spark: SparkSession, sf: str) -> IntervalRelation:
    """The price bands, and one more that is inserted."""
    rows = price(spark, sf).df.select("s", "e", F.col("p_size").cast("long").alias("v"))
    return IntervalRelation(rows.unionByName(spark.range(1).select(*[F.lit(x).cast("long").alias(c) for c, x in zip("sev", INSERTED)])))


INSERTED = (5, 100_000, 1)
PRICE = "SELECT p_partkey, p_brand, p_size, p_size AS v, CAST(round(p_retailprice * 90) AS BIGINT) AS s, CAST(round(p_retailprice * 110) AS BIGINT) AS e FROM part"


def lines(spark: SparkSession, sf: str) -> IntervalRelation:
    """Line items from their number for as many places as they have pieces: few different intervals, however many rows."""
    li = table(spark, sf, "lineitem").select(F.col("l_linenumber").cast("long").alias("s"), F.floor("l_quantity").cast("long").alias("q"))
    return IntervalRelation(li.select("s", (F.col("s") + F.col("q")).alias("e")).where("s <= e"), value=None)


LINES = "SELECT * FROM (SELECT CAST(l_linenumber AS BIGINT) AS s, CAST(l_linenumber + floor(l_quantity) AS BIGINT) AS e, CAST(NULL AS BIGINT) AS v FROM lineitem) WHERE s <= e"


def lengths(spark: SparkSession, sf: str) -> IntervalRelation:
    """Documents from 0 to their last character: all start together."""
    d = table(spark, sf, "documents").where("n_chars > 0").select("doc_id", "lang", F.lit(0).cast("long").alias("s"), (F.col("n_chars") - 1).alias("e"))
    return IntervalRelation(d, value=None, seq="doc_id")


LENGTHS = "SELECT doc_id, lang, CAST(0 AS BIGINT) AS s, n_chars - 1 AS e, CAST(NULL AS BIGINT) AS v FROM documents WHERE n_chars > 0"


def turns(spark: SparkSession, sf: str) -> IntervalRelation:
    """Turns of conversations until the last turn: a tiny domain."""
    c = table(spark, sf, "conversations").select("conv_id", "turn", "role")
    return IntervalRelation(c.select("conv_id", "role", F.col("turn").alias("s"), F.max("turn").over(Window.partitionBy("conv_id")).alias("e")), value=None)


TURNS = "SELECT conv_id, role, turn AS s, max(turn) OVER (PARTITION BY conv_id) AS e, CAST(NULL AS BIGINT) AS v FROM conversations"
# The worked example's rows (value, start, end), in file order, with neutral names.
EXAMPLE_ROWS = (("A", 40, 18, INF), ("B", 45, 8, 20), ("C", 35, 7, 12), ("C", 37, 18, 21))


def example(extra: tuple = ()) -> Callable[[SparkSession, str], IntervalRelation]:
    def frame(spark: SparkSession, sf: str) -> IntervalRelation:
        rows = [(i, *r) for i, r in enumerate((*EXAMPLE_ROWS, *extra))]
        return IntervalRelation(spark.createDataFrame(rows, "seq long, who string, v long, s long, e long"), seq="seq")

    return frame


def example_sql(extra: tuple = ()) -> str:
    rows = ", ".join(f"('{w}', CAST({v} AS BIGINT), CAST({s} AS BIGINT), CAST({e} AS BIGINT))" for w, v, s, e in (*EXAMPLE_ROWS, *extra))
    return f"SELECT * FROM (VALUES {rows}) AS x(who, v, s, e)"


MORE = (("D", 1, 5, 50),)
SOURCES = {
    "fulfil": Source(fulfil, FULFIL), "tenure": Source(tenure, TENURE), "dwell": Source(dwell, DWELL), "event": Source(happenings, HAPPENINGS),
    **{f"mix{q}": Source(mixture(q), mixture_sql(q)) for q in (0, 57, 89)},
    "price": Source(price, PRICE), "len": Source(lengths, LENGTHS), "turns": Source(turns, TURNS),
    "lines": Source(lines, LINES),
    "price_insert": Source(price_insert, f"SELECT s, e, CAST(v AS BIGINT) AS v FROM ({PRICE}) UNION ALL SELECT CAST({INSERTED[0]} AS BIGINT), CAST({INSERTED[1]} AS BIGINT), CAST({INSERTED[2]} AS BIGINT)"),
    "example": Source(example(), example_sql()), "example_insert": Source(example(MORE), example_sql(MORE)),
}
