"""Streams against brute force: late rows, look-back, closing rows, and workers without the package."""

import random
import subprocess
import sys

import pytest
from pyspark.sql import functions as F

from tempagg.functions.model import INF
from tempagg.streaming import instants

HOUR = 3_600_000_000
rnd = random.Random(9)


def rows_of(n=160):
    """(key, start, end, value, order of arrival): arrivals up to 20 hours after the start."""
    out = []
    for i in range(n):
        s = rnd.randint(0, 100) * HOUR + rnd.randint(0, 999)
        e = INF if i % 40 == 0 else s + rnd.randint(0, 30) * HOUR
        out.append((rnd.choice("ab"), s, e, rnd.randint(1, 9), s + rnd.randint(0, 20 * HOUR)))
    return out


def frame(spark, rows):
    df = spark.createDataFrame(rows, "key string, s long, e long, v long, at long")
    return df.withColumn("ts", F.timestamp_micros("s")).withColumn("seq", F.col("at"))


def brute(rows):
    out = []
    for k in sorted({r[0] for r in rows}):
        mine = [r for r in rows if r[0] == k]
        cuts = sorted({0} | {r[1] for r in mine} | {r[2] + 1 for r in mine if r[2] < INF})
        for i, a in enumerate(cuts):
            held = [r[3] for r in mine if r[1] <= a <= r[2]]
            out.append((k, a, cuts[i + 1] - 1 if i + 1 < len(cuts) else INF, len(held), sum(held)))
    return out


def intervals(df):
    return sorted((r.key, r.iv_start, r.iv_end, r.c, r.sm) for r in df.collect() if r.kind == "interval")


def test_bounded_input_gives_the_whole_line(spark):
    rows = rows_of()
    got = instants.replay(spark, instants.stream_temporal_aggregate(instants.staged(frame(spark, rows), "at"), bound="20 hours"))
    assert intervals(got) == brute(rows)


@pytest.mark.parametrize("late", ["report", "drop", "fail"])
def test_rows_that_break_the_bound(spark, late):
    rows = rows_of(80)
    bad = ("a", 2 * HOUR, 3 * HOUR, 5, 140 * HOUR)
    df = frame(spark, [*rows, bad, ("a", 139 * HOUR, 139 * HOUR, 1, 139 * HOUR), ("b", 141 * HOUR, 141 * HOUR, 1, 141 * HOUR)]).withColumn("ts", F.timestamp_micros("at"))
    stream = instants.stream_temporal_aggregate(instants.staged(df, "at", files=12), bound="20 hours", recorded=True, late=late)
    if late == "fail":
        with pytest.raises(Exception, match="start before what has been given out"):
            instants.replay(spark, stream).collect()
        return
    got = instants.replay(spark, stream)
    found = [(r.key, r.iv_start, r.iv_end) for r in got.collect() if r.kind == "late"]
    assert found == ([bad[:3]] if late == "report" else [])
    assert intervals(got) == brute([*rows, ("a", 139 * HOUR, 139 * HOUR, 1, 0), ("b", 141 * HOUR, 141 * HOUR, 1, 0)])


def test_look_back_by_count(spark):
    ordered = sorted(rows_of(), key=lambda r: r[1:3])
    k = 5
    for at in range(0, len(ordered) - 2 * k + 1, 2 * k):
        ordered[at], ordered[at + k] = ordered[at + k], ordered[at]
    rows = [(*r[:4], i) for i, r in enumerate(ordered)]
    got = instants.replay(spark, instants.stream_temporal_aggregate(instants.staged(frame(spark, rows), "at"), k=k))
    assert intervals(got) == brute(rows)


def test_either_bound_or_k(spark):
    df = spark.readStream.format("rate").load()
    for wrong in ({}, {"bound": "1 day", "k": 2}):
        with pytest.raises(ValueError, match="either"):
            instants.stream_temporal_aggregate(df, **wrong)


def test_processor_needs_no_package_on_the_worker(tmp_path):
    from pyspark import cloudpickle

    from tempagg.streaming.processor import InstantAggregator

    (tmp_path / "p").write_bytes(cloudpickle.dumps(InstantAggregator(None, 5)))
    code = f"import pickle; t = pickle.load(open({str(tmp_path / 'p')!r}, 'rb')); import sys; assert 'tempagg' not in sys.modules; print(t.slack)"
    got = subprocess.run([sys.executable, "-c", code], capture_output=True, text=True, cwd=tmp_path, check=False)
    assert got.stdout.strip().endswith("5"), got.stderr
