"""All strategies against brute force on small relations with null values, open ends, repeated rows and groups."""

import random

import pytest

from tempagg.functions.aggregates import AggSpec
from tempagg.functions.model import INF, IntervalRelation
from tempagg.operators import orderedness
from tempagg.operators.temporal import STRATEGIES, temporal_aggregate

AGGS = [AggSpec("cnt"), AggSpec("nv", "count_value"), AggSpec("sm", "sum"), AggSpec("av", "avg"), AggSpec("mn", "min"), AggSpec("mx", "max")]
rnd = random.Random(3)
ROWS = [(rnd.choice("xy"), rnd.choice([None, rnd.randint(-50, 50)]), s, rnd.choice([INF, s, s + rnd.randint(0, 40)])) for s in (rnd.randint(0, 60) for _ in range(40))]
ROWS += ROWS[:3]


def brute(rows):
    t, out = sorted({0} | {r[2] for r in rows} | {r[3] + 1 for r in rows if r[3] < INF}), []
    for i, a in enumerate(t):
        z = [r for r in rows if r[2] <= a <= r[3]]
        v = [r[1] for r in z if r[1] is not None]
        out.append((a, t[i + 1] - 1 if i + 1 < len(t) else INF, len(z), len(v), sum(v) if v else None, sum(v) / len(v) if v else None, min(v) if v else None, max(v) if v else None))
    return out


def relation(spark, rows):
    return IntervalRelation(spark.createDataFrame([(i, *r) for i, r in enumerate(rows)], "seq long, g string, v long, s long, e long"), seq="seq")


@pytest.mark.parametrize("strategy", STRATEGIES)
@pytest.mark.parametrize("rows", [ROWS, []], ids=["rows", "empty"])
def test_strategy(spark, strategy, rows):
    width = {"list_sql": 1, "sweep": 4}.get(strategy, 6)
    for shards in (1, 3):
        got = temporal_aggregate(relation(spark, rows), AGGS[:width], strategy=strategy, shards=shards, k=100)
        assert sorted(map(tuple, got.collect())) == [r[: 2 + width] for r in brute(rows)]


@pytest.mark.parametrize("strategy", ["sweep", "cover", "tree", "sort_ktree", "two_scan"])
def test_groups(spark, strategy):
    width = 4 if strategy == "sweep" else 6
    got = temporal_aggregate(relation(spark, ROWS), AGGS[:width], ["g"], strategy=strategy, shards=3)
    assert sorted(map(tuple, got.collect())) == sorted((g, *r[: 2 + width]) for g in "xy" for r in brute([r for r in ROWS if r[0] == g]))


def test_nulls_and_reversed(spark):
    df = spark.createDataFrame([(1, None, 5), (2, 3, None), (3, 9, 2)], "v long, s long, e long")
    assert sorted(map(tuple, temporal_aggregate(IntervalRelation(df), AGGS[:1]).collect())) == [(0, 2, 1), (3, 5, 2), (6, INF, 1)]


def test_perturb_reaches_its_measure(spark):
    rel = IntervalRelation(spark.range(800).selectExpr("id AS seq", "id * 10 AS s", "id * 10 + 3 AS e", "1L AS v"), seq="seq")
    for k, p in ((4, 0.08), (40, 0.14)):
        x = orderedness.k_ordered_percentage(orderedness.perturb(rel, k, p)).first()
        assert x.k == k and abs(x.percentage - p) < 0.05


def test_scans_of_whole_jobs_and_no_python_in_the_sweep(spark):
    import tempfile

    from tempagg.operators import costs

    path = tempfile.mkdtemp(prefix="sc-")
    spark.range(5000).selectExpr("id AS s", "id + 5 AS e", "id AS v", "id AS payload").write.mode("overwrite").parquet(path)
    rel = IntervalRelation(spark.read.parquet(path))
    for strategy, n in (("sweep", 1), ("cover", 1), ("tree", 1), ("list", 1), ("sort_ktree", 1), ("two_scan", 2)):
        assert costs.scans_run(lambda s=strategy: temporal_aggregate(rel, AGGS[:3], strategy=s).collect(), path, spark) == n, strategy
    out = temporal_aggregate(rel, AGGS[:3], strategy="sweep")
    plan = out._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and "payload" not in plan
    seen = costs.spark_costs(lambda: out.count(), spark)
    assert seen["stages"] > 0 and seen["shuffle_rows"] > 0


@pytest.mark.parametrize("shards", [64, 10_000])
def test_many_shards(spark, shards):
    rows = [(None, i % 7, (i * 37) % 4000, INF if i % 50 == 0 else (i * 37) % 4000 + i % 900) for i in range(3000)]
    want = [r[:2] + r[2:3] + r[6:8] for r in brute(rows)]
    for strategy in ("sweep", "tree"):
        use = AGGS[:1] if strategy == "sweep" else [AGGS[0], AGGS[4], AGGS[5]]
        got = temporal_aggregate(relation(spark, rows), use, strategy=strategy, shards=shards)
        assert sorted(map(tuple, got.collect())) == [w[: 2 + len(use)] for w in want]


def test_limited_memory(spark):
    from tempagg.functions.aggregates import lifted
    from tempagg.plans import strategies as st

    rows = [(None, 1, s, s + rnd.randint(0, 900)) for s in (rnd.choice([5, 5, 5, rnd.randint(0, 3000)]) for _ in range(3000))]
    rel = relation(spark, rows)
    got = temporal_aggregate(rel, AGGS[:1], strategy="tree", max_nodes=129)
    assert sorted(map(tuple, got.collect())) == [r[:3] for r in brute(rows)]
    cx = st.Context(rel.rows().select("s", "e", *lifted(["c"])), ["c"], [], max_nodes=129)
    nodes = [r.nodes for r in st.shard_costs(cx).collect()]
    assert max(nodes) <= 129 and len(nodes) >= len(brute(rows)) * 2 // 129


def test_violations(spark):
    rows = [(None, 1, s, s + 20) for s in range(0, 3000, 3)] + [(None, 1, 6, 40), (None, 1, 9, 11)]
    rel = relation(spark, rows)
    for how in ("repair", "replan"):
        got = temporal_aggregate(rel, AGGS[:1], strategy="ktree", k=1, shards=1, on_violation=how)
        assert sorted(map(tuple, got.collect())) == [r[:3] for r in brute(rows)]
    letters: list = []
    got = temporal_aggregate(rel, AGGS[:1], strategy="ktree", k=1, shards=1, on_violation="dead_letter", dead_letters=letters)
    assert sorted(map(tuple, got.collect())) == [r[:3] for r in brute(rows[:1000])]
    assert sorted((r.s, r.e) for r in letters[0].collect()) == [(6, 40), (9, 11)]
    with pytest.raises(Exception, match="ordered"):
        temporal_aggregate(rel, AGGS[:1], strategy="ktree", k=1, shards=1).collect()


def test_user_defined_and_other_aggregates(spark):
    import statistics

    from tempagg.functions.aggregates import State, define_aggregate, define_state, ordered_by
    from pyspark.sql import functions as F

    define_state("low3", State(lambda v: (v % 3).cast("long"), F.min, None, False, "<"))
    define_aggregate("spread3", ("low3", "mx"), lambda: F.col("mx") - F.col("low3"))
    aggs = [AggSpec("x", "spread3"), AggSpec("sd", "stddev_pop"), AggSpec("vs", "var_samp"), AggSpec("any", "bool_or"), AggSpec("all", "bool_and")]
    rows = [r for r in ROWS if r[1] is not None]
    for strategy in ("cover", "tree", "two_scan", "auto"):
        got = sorted(map(tuple, temporal_aggregate(relation(spark, rows), aggs, strategy=strategy).collect()))
        for a, _, x, sd, vs, some, every in got:
            v = [r[1] for r in rows if r[2] <= a <= r[3]]
            low = min((int(__import__("math").fmod(i, 3)) for i in v), default=None)
            assert x == (max(v) - low if v else None) and some == (any(v) if v else None) and every == (all(v) if v else None)
            assert (sd is None) == (not v) and (not v or abs(sd - statistics.pstdev(v)) < 1e-6)
            assert (vs is None) == (len(v) < 2) and (len(v) < 2 or abs(vs - statistics.variance(v)) < 1e-6)
    first = ordered_by("who", "g", "seq")
    got = temporal_aggregate(relation(spark, rows), [first], strategy="cover").collect()
    for r in got:
        held = sorted((x[0], i) for i, x in enumerate(rows) if x[2] <= r.iv_start <= x[3])
        assert r.who == (held[0][1] if held else None)


def test_approximate_distinct_per_instant(spark):
    got = temporal_aggregate(relation(spark, ROWS), [AggSpec("d", "approx_distinct")]).collect()
    for r in got:
        want = len({x[1] for x in ROWS if x[2] <= r.iv_start <= x[3] and x[1] is not None})
        assert abs(r.d - want) <= 0.05 * want


def test_planner_chooses(spark):
    from tempagg.plans import planner

    rel = relation(spark, ROWS)
    big = planner.Stats(10_000_000, 5_000_000, 0, 1 << 60, 0.0, 0.5)
    pick = lambda h, aggs=AGGS: planner.choose_strategy(big, aggs, h).strategy
    hint = planner.OrderHints
    assert pick(hint(), AGGS[:3]) == "sweep" and pick(hint(sorted=True)) == "sort_ktree" and pick(hint(k=40)) == "ktree"
    assert pick(hint()) == "tree" and pick(hint(memory_cheap=False)) == "sort_ktree" and pick(hint(retroactive_bound=9)) == "sort_ktree"
    assert planner.choose_strategy(planner.collect_stats(rel), AGGS).strategy == "list"
    for h in (hint(), hint(faithful=True), hint(faithful=True, sorted=True)):
        got = temporal_aggregate(rel, AGGS, hints=h)
        assert sorted(map(tuple, got.collect())) == brute(ROWS)


def test_order_examples(spark):
    swapped = [4, 5, 6, 1, 2, 3]  # six rows, each three places off
    rel = IntervalRelation(spark.createDataFrame([(i, s, s, 1) for i, s in enumerate(swapped)], "seq long, s long, e long, v long"), seq="seq")
    x = orderedness.k_ordered_percentage(rel).first()
    assert (x.k, x.percentage) == (3, 1.0)


def test_attach_by_valid_time(spark):
    from tempagg.operators.joins import attach_aggregate

    rel = relation(spark, ROWS)
    res = temporal_aggregate(rel, AGGS[:1])
    df = rel.df.withColumns({"f": rel.df.s + 5, "t": rel.df.s + 9})
    want = brute(ROWS)
    for valid, lo, hi in ((None, lambda r: r[2], lambda r: r[3]), (("f", "t"), lambda r: r[2] + 5, lambda r: r[2] + 9), ((10, 20), lambda r: 10, lambda r: 20)):
        got = sorted((r.seq, r.iv_start, r.cnt) for r in attach_aggregate(df, res, valid=valid).collect())
        assert got == sorted((i, w[0], w[2]) for i, r in enumerate(ROWS) for w in want if w[0] <= hi(r) and w[1] >= lo(r))
    assert attach_aggregate(df, res, valid=(9, 3), how="left").where("cnt is null").count() == len(ROWS)


def test_as_known(spark):
    rows = [(1, 0, 9, 0, 4), (2, 3, 12, 5, None), (3, 6, 8, 2, None)]
    rel = IntervalRelation(spark.createDataFrame(rows, "v long, s long, e long, f long, t long"))
    got = temporal_aggregate(rel.as_known(4, "f", "t"), AGGS[:1]).collect()
    assert sorted(map(tuple, got)) == [(0, 5, 1), (6, 8, 2), (9, 9, 1), (10, INF, 0)]


def test_second_dimension(spark):
    from tempagg.operators.temporal import plane_aggregate

    rows = [(0, 9, 0, 250), (5, 20, 120, 130), (8, 8, 300, 310)]
    rel = IntervalRelation(spark.createDataFrame([(1, *r) for r in rows], "v long, s long, e long, x long, y long"))
    got = sorted(map(tuple, plane_aggregate(rel, "x", "y", 100, AGGS[:1]).collect()))
    want = []
    for cell in (0, 1, 2, 3):
        held = [(None, 1, s, e) for s, e, x, y in rows if x // 100 <= cell <= y // 100]
        want += [(cell, *r[:3]) for r in brute(held)] if held else []
    assert got == want


def test_written_stages_go(spark):
    import os

    from tempagg import runtime

    mark = runtime.written_mark()
    out = temporal_aggregate(relation(spark, ROWS), AGGS, strategy="tree")
    out.collect()
    paths = runtime._WRITTEN[mark:]
    assert paths and all(os.path.exists(p.replace("file:", "")) for p in paths)
    runtime.drop_written(spark, mark)
    assert not any(os.path.exists(p.replace("file:", "")) for p in paths) and runtime.written_mark() == mark
