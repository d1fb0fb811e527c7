"""What a job leaves to grow with its input: joins that pass no side through the driver, pairs that are counted and not made."""

import random
import time

import duckdb
import numpy as np
import pyarrow as pa
import pytest

from tempagg import registry
from tempagg.functions.aggregates import AggSpec
from tempagg.functions.model import INF, IntervalRelation
from tempagg.kernels import arrays
from tempagg.operators import costs, dominance
from tempagg.operators.temporal import temporal_aggregate
from tempagg.plans import strategies

SF = "/root/testdata/sf0.001"


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_cover_broadcasts_no_intervals_and_no_blocks(spark):
    rows = spark.range(500).selectExpr("id as s", "id + 90 as e", "id as v")
    got = temporal_aggregate(IntervalRelation(rows), [AggSpec("most", "max")], strategy="cover")
    assert "Broadcast" not in plan_of(got)
    assert {(r.iv_start, r.most) for r in got.where("iv_start in (0, 100, 550)").collect()} == {(0, 0), (100, 100), (550, 499)}


@pytest.mark.parametrize("share", [57, 89])
def test_cover_of_a_mixture_broadcasts_nothing(spark, share):
    got = registry.queries()[f"ta_mix{share}_cover"](spark, SF)
    assert "Broadcast" not in plan_of(got)
    want = duckdb.sql(registry.oracle_sql()[f"ta_mix{share}_cover"].replace("FROM events", f"FROM '{SF}/events.parquet'")).fetchall()
    assert sorted(tuple(r) for r in got.collect()) == sorted(want)


@pytest.mark.parametrize("share", [57, 89])
def test_tasks_send_the_driver_small_digests_of_a_mixture(spark, share):
    ids = spark.range(400_000).selectExpr("id % 999983 * 7 as s", f"id % 999983 * 7 + if(id % 100 < {share}, 200000 + id * 7919 % 600001, 1 + id * 7919 % 1000) as e", "id as v")
    sent = lambda: {(x.stageId(), x.attemptId()): x.resultSize() / max(1, x.numCompleteTasks()) for x in stages()}

    def stages():
        sc = spark.sparkContext
        sc._jsc.sc().listenerBus().waitUntilEmpty()
        got = sc._jsc.sc().statusStore().stageList(None, False, False, sc._gateway.new_array(sc._jvm.double, 0), None)
        return [got.apply(i) for i in range(got.size())]

    known = sent()
    cx = strategies.Context(IntervalRelation(ids).rows().selectExpr("s", "e", "1L as c"), ["c"], [])
    assert cx.facts["rows"] == 400_000 and len(cx.facts["sizes"]) == strategies.SHARES - 1
    most = max(x for key, x in sent().items() if key not in known)
    assert most < 1 << 20  # a greater result travels in blocks, that the driver fetches beside its heap
    exact = [r.e + 1 for r in ids.select("e").sort("e").collect()]
    for i, x in enumerate(cx.facts["e_marks"], 1):  # a mark misses its quantile by a small part of a share
        place = np.searchsorted(exact, x) / len(exact)
        assert abs(place - i / strategies.SHARES) < 0.25 / strategies.SHARES


@pytest.mark.parametrize("tasks", [4, 40])
def test_tasks_send_the_driver_no_digests_of_a_mixture(spark, tasks):
    rows = spark.range(400_000).selectExpr("id % 999983 * 7 as s", "id % 999983 * 7 + if(id % 100 < 89, 200000 + id * 7919 % 600001, 1 + id * 7919 % 1000) as e", "id as v")
    sc = spark.sparkContext

    def sent():
        sc._jsc.sc().listenerBus().waitUntilEmpty()
        got = sc._jsc.sc().statusStore().stageList(None, False, False, sc._gateway.new_array(sc._jvm.double, 0), None)
        return {(x.stageId(), x.attemptId()): x.resultSize() / max(1, x.numCompleteTasks()) for x in (got.apply(i) for i in range(got.size()))}

    before = {c: spark.conf.get(c) for c in ("spark.sql.shuffle.partitions", "spark.sql.adaptive.coalescePartitions.enabled")}
    try:
        spark.conf.set("spark.sql.shuffle.partitions", tasks)
        spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
        known = sent()
        cx = strategies.Context(IntervalRelation(rows).rows().selectExpr("s", "e", "1L as c"), ["c"], [], shards=8)
        assert len(cx.cuts) == 7 and len(cx.facts["sizes"]) == strategies.SHARES - 1
        assert max(x for key, x in sent().items() if key not in known) < 1 << 16
    finally:
        for c, v in before.items():
            spark.conf.set(c, v)


@pytest.mark.parametrize("by", [[], ["g"]])
@pytest.mark.parametrize("threshold", ["-1", "10m", "1g"])
def test_ends_of_intervals_take_no_join(spark, by, threshold):
    rows = spark.range(3_000).selectExpr("id * 3 as s", "id * 3 + id % 50 * 40 as e", "1L as c", "if(id % 5 = 0, null, id % 3) as g").select(*by, "s", "e", "c")
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    try:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", threshold)
        got = strategies.constant_intervals(strategies.Context(rows, ["c"], by, shards=6))
        assert "Join" not in plan_of(got)  # the intervals are the size of the result: no plan may send them through the driver
        found = sorted((tuple(r) for r in got.select(*by, "iv_start", "iv_end").collect()), key=str)
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    cuts: dict = {}
    for r in rows.collect():
        cuts.setdefault(tuple(r[c] for c in by), {0}).update((r.s, r.e + 1))
    want = [(*g, a, b - 1) for g, x in cuts.items() for a, b in zip(sorted(x), [*sorted(x)[1:], INF + 1])]
    assert found == sorted(want, key=str)


@pytest.mark.parametrize("relation", ["overlap", "contains"])
@pytest.mark.parametrize("differ", [("k",), ("k", "z")])
def test_pairs_are_counted_as_a_join_would(spark, monkeypatch, relation, differ):
    rng = random.Random(7)
    few = lambda n: None if rng.random() < 0.05 else rng.randrange(n)
    rows = [(few(40), few(4), few(30), few(30)) for _ in range(300)]  # inverted intervals, repeated keys and nulls among them
    monkeypatch.setattr(dominance, "PART", 40)
    got = dominance.pair_count(spark.createDataFrame(rows, "k int, z int, s long, e long"), relation, "s", "e", differ).first().n
    meet = (lambda a, b: a[2] <= b[3] and b[2] <= a[3]) if relation == "overlap" else (lambda a, b: a[2] <= b[2] and b[3] <= a[3])
    at = [{"k": 0, "z": 1}[c] for c in differ]
    whole = [r for r in rows if None not in [r[2], r[3], *[r[i] for i in at]]]
    assert got == sum(meet(a, b) and all(a[i] != b[i] for i in at) for a in whole for b in whole)


@pytest.mark.parametrize("name", ["op_join_theta", "op_join_containment"])
def test_no_join_makes_the_pairs(spark, name):
    got = registry.queries()[name](spark, SF)
    plan = got._jdf.queryExecution().optimizedPlan().toString()
    assert "p_partkey" not in plan.replace("_g0", "") and "k2" not in plan  # parts are joined at most, no rows
    assert got.collect() == [tuple(r) for r in duckdb.sql(registry.oracle_sql()[name].replace("FROM part", f"FROM '{SF}/part.parquet'")).fetchall()]


@pytest.mark.parametrize("options", [{}, {"by": ["g"]}, {"by": ["g"], "group_boundaries": "global"}])
def test_two_scan_joins_only_the_cells_that_a_row_starts_and_ends_in(spark, options):
    rows = spark.range(600).selectExpr("id * 3 as s", "if(id % 7 = 0, id * 3, 1500 + id * 2) as e", "id as v", "id % 3 as g")
    aggs = [AggSpec("c"), AggSpec("total", "sum"), AggSpec("most", "max")]
    got = temporal_aggregate(IntervalRelation(rows), aggs, strategy="two_scan", **options)
    assert "_lc" not in got._jdf.queryExecution().optimizedPlan().toString()  # the cells of a row are not listed one by one
    if "group_boundaries" not in options:
        assert sorted(got.collect()) == sorted(temporal_aggregate(IntervalRelation(rows), aggs, strategy="cover", **options).collect())
    else:
        cut = {t for i in range(600) for t in (i * 3, (i * 3 if i % 7 == 0 else 1500 + i * 2) + 1)} | {0}
        assert got.count() == 3 * len(cut)


def test_a_split_makes_short_lists_one_after_the_other(monkeypatch):
    most = []

    class Watched(arrays.BucketList):
        def add(self, *row):
            super().add(*row)
            most.append(self.n)

    monkeypatch.setattr(arrays, "BucketList", Watched)
    n = 5_000
    s = np.arange(n) * 10
    batch = pa.record_batch([pa.array(s), pa.array(s + 4), pa.array(np.ones(n, np.int64))], ["s", "e", "c"])
    out = pa.schema([("s", pa.int64()), ("e", pa.int64()), ("late", pa.bool_()), ("c", pa.int64())])
    got = pa.Table.from_batches(strategies._split_kernel("list", [], ["c"], "+", 0, arrays.INF, out, 1, False, "raise")([batch]))
    assert sorted(got.column("s").to_pylist()) == s.tolist() and max(most) < n


def test_a_deep_tree_takes_no_pass_a_level():
    n = 20_000
    s = np.arange(n) * 2  # in order of time: the tree is a chain
    began = time.process_time()
    starts, (held,), nodes, visits = arrays.tree("+", s, s + 5, [np.ones(n, np.int64)], 0, arrays.INF)
    assert time.process_time() - began < 5
    assert len(starts) == len(held) == n + 3 and nodes == 2 * n + 5 and visits > n * n / 4
    at = np.arange(0, 2 * n + 6)
    want = np.array([np.count_nonzero((s[max(0, t // 2 - 5) : t // 2 + 1] <= t) & (t <= s[max(0, t // 2 - 5) : t // 2 + 1] + 5)) for t in at.tolist()])
    assert (held[np.searchsorted(starts, at, "right") - 1] == want).all()


def test_blocks_of_a_row_are_the_fewest_and_sought_up_to_its_length(spark):
    rng = random.Random(3)
    rows = [(a, a + 1 + rng.randrange(1 << rng.randrange(11))) for a in (rng.randrange(900) for _ in range(300))]
    df = spark.createDataFrame(rows, "_a long, _b long").withColumn("x", strategies._blocks(11))
    for r in df.collect():
        want, a = [], r._a
        while a < r._b:  # the greatest aligned block that starts here and ends within the row
            level = next(k for k in range(11, -1, -1) if a % (1 << k) == 0 and a + (1 << k) <= r._b)
            want.append((level, a >> level))
            a += 1 << level
        assert sorted((x.level, x.block) for x in r.x) == sorted(want)
    assert "bin(" in df._jdf.queryExecution().analyzed().toString()


def test_shards_of_short_rows_are_even(spark):
    cx = strategies.Context(spark.range(60_000).selectExpr("id as s", "id + 5 as e", "1L as c"), ["c"], [], shards=12)
    edges = [0, *cx.cuts, 60_006]
    assert len(cx.cuts) == 11 and max(b - a for a, b in zip(edges, edges[1:])) < 1.25 * 60_000 / 12


READ = [
    ("cost_claims", "lineitem"),
    ("cost_state_bytes", "lineitem"),
    ("op_udtf_sql", "part"),
    ("ord_block_swap", "events"),
    ("ord_table2", "events"),
    ("ta_drop_empty", "events"),
    ("ta_example_all_aggs", "part"),
    ("ta_example_count", "part"),
    ("ta_example_insert", "part"),
    ("ta_example_list_sql", "lineitem"),
]


@pytest.mark.parametrize("name, read", READ)
def test_query_reads_its_table(spark, name, read):
    assert costs.scans_run(lambda: registry.queries()[name](spark, SF).collect(), f"{read}.parquet", spark) > 0
