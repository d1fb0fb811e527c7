"""What the methods cost: nodes, visits, bytes, scans, and a growth exponent."""

from __future__ import annotations

import math
import random
import time
from dataclasses import dataclass
from types import SimpleNamespace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tempagg.functions.model import INF, IntervalRelation
from tempagg.kernels import core
from tempagg.runtime import ship

NODE_BYTES = 16
COLUMNS = "method string, k int, rows long, nodes long, peak_nodes long, peak_bytes long, visits long, depth long, retired long, latency long, cpu_ms double"
#: Rows of the largest relation in the experiments; the faithful kernels run in one task and take no more.
EXPERIMENT_ROWS = 1 << 16


def kernel_costs(rel: IntervalRelation, method: str, k: int = 1, shuffle_seed: int | None = None, page: int | None = None) -> DataFrame:
    """One row of counters of a faithful kernel over the whole relation in arrival order, in a single task.

    These are the reference's experiments, of bounded size (its largest has 64K rows), and not a way to aggregate: a larger
    relation is refused.  What shards hold and do at any size is in :func:`tempagg.plans.strategies.shard_costs`.
    """
    ship(rel.df.sparkSession)
    rows = rel.rows(extra=(rel.seq,)).select(F.col(rel.seq).alias("seq"), "s", "e")
    n = rows.limit(EXPERIMENT_ROWS + 1).count()
    if n > EXPERIMENT_ROWS:
        raise ValueError(f"the faithful kernels take {EXPERIMENT_ROWS} rows at most")

    def run(key, table):
        d = table.sort_by([("seq", "ascending"), ("s", "ascending"), ("e", "ascending")]).to_pydict()
        return measured(method, list(zip(d["s"], d["e"])), k, shuffle_seed, page)

    return rows.withColumn("_g", F.lit(0)).groupBy("_g").applyInArrow(run, COLUMNS)


def measured(method: str, spans: list[tuple[int, int]], k: int = 1, shuffle_seed: int | None = None, page: int | None = None):
    """Counters and CPU time of a faithful kernel; sorting, where the method sorts, is within the time.

    ``shuffle_seed``: the rows are first put in random order, within pages of ``page`` rows if given.
    """
    import pyarrow as pa

    if shuffle_seed is not None:
        rng, size = random.Random(shuffle_seed), page or max(1, len(spans))
        pages = [spans[at : at + size] for at in range(0, len(spans), size)]
        for p in pages:
            rng.shuffle(p)
        spans = [x for p in pages for x in p]
    began = time.process_time()
    rows = sorted(spans) if method == "sort_ktree" else spans
    _, n = core.counted("ktree" if method.endswith("ktree") else method, ((s, e, (1,)) for s, e in rows), k=k)
    spent = (time.process_time() - began) * 1000
    return pa.table({"method": [method], "k": pa.array([k], pa.int32()), "rows": [n.rows], "nodes": [n.allocated], "peak_nodes": [n.peak], "peak_bytes": [n.peak * NODE_BYTES], "visits": [n.visits], "depth": [n.depth], "retired": [n.retired], "latency": [n.latency], "cpu_ms": [spent]})


def disturbed(spans: list[tuple[int, int]], k: int, percentage: float) -> list[tuple[int, int]]:
    """Spans put in time order and disturbed by the recipe of :func:`tempagg.operators.orderedness.perturb`."""
    out, done = sorted(spans), 0
    for block in range(len(out) // (2 * k)):
        for i in range(block * 2 * k, block * 2 * k + k):
            if math.floor((done + 1) * percentage + 1e-9) > math.floor(done * percentage + 1e-9):
                out[i], out[i + k] = out[i + k], out[i]
            done += 1
    return out


@dataclass(frozen=True)
class Run:
    """One cell of the experiments: relation (rows, long-lived share, seed), order of arrival, and method."""

    n: int
    long: float
    seed: int
    method: str
    order: str = "random"  # random, sorted, page (random within pages of 64 sorted rows), or nearly (by k and percentage)
    k: int = 1
    percentage: float = 0.0


def grid(sizes: tuple[int, ...], shares: tuple[float, ...] = (0.0, 0.4, 0.8), seeds: tuple[int, ...] = (1, 2, 3), ks: tuple[int, ...] = (4, 40, 400), percentages: tuple[float, ...] = (0.02, 0.08, 0.14)) -> list[Run]:
    """List and tree on random, sorted and nearly sorted input; k = 1 after a sort; each k with each percentage."""
    out = []
    for n, long, seed in ((n, x, s) for n in sizes for x in shares for s in seeds):
        out += [Run(n, long, seed, m, o) for m in ("list", "tree") for o in ("random", "sorted")]
        out += [Run(n, long, seed, "tree", "page"), Run(n, long, seed, "tree", "nearly", 40, 0.08), Run(n, long, seed, "list", "nearly", 40, 0.08)]
        out += [Run(n, long, seed, "sort_ktree", o) for o in ("random", "sorted")]
        out += [Run(n, long, seed, "ktree", "nearly", k, p) for k in ks if 4 * k <= n for p in percentages]
    return out


def experiment(spark: SparkSession, runs: list[Run], sf: str | None = None) -> DataFrame:
    """The counters of each run with its parameters.  A run is a task; relations are made in the engine, of 64K rows at most.

    ``sf``: their rows are line items, of which those of least hash are drawn from the whole table, as many as a run's size asks.
    """
    from tempagg.sources.relations import drawn, synth

    if max(r.n for r in runs) > EXPERIMENT_ROWS:
        raise ValueError(f"experiments take {EXPERIMENT_ROWS} rows at most")
    ship(spark)
    table = spark.createDataFrame([(i, r.n, r.long, r.seed) for i, r in enumerate(runs)], "run int, n int, long double, seed int")
    ids = drawn(spark, sf, max(r.n for r in runs)) if sf else None
    rows = None
    for n, long, seed in sorted({(r.n, r.long, r.seed) for r in runs}):
        one = synth(spark, n, long, seed, ids).df.select(F.lit(n).alias("n"), F.lit(long).alias("long"), F.lit(seed).alias("seed"), "seq", "s", "e")
        rows = one if rows is None else rows.unionByName(one)

    def run(key, table):
        import pyarrow as pa

        r = runs[key[0].as_py()]
        d = table.sort_by("seq").to_pydict()
        spans = list(zip(d["s"], d["e"]))  # their starts are drawn at random, so this is random order
        if r.order in ("sorted", "page"):
            spans.sort()
        elif r.order == "nearly":
            spans = disturbed(spans, r.k, r.percentage)
        got = measured(r.method, spans, r.k, r.seed if r.order == "page" else None, 64)
        fixed = pa.table({"n": pa.array([r.n], pa.int32()), "long": [r.long], "seed": pa.array([r.seed], pa.int32()), "input": [r.order], "percentage": [r.percentage]})
        for name in got.column_names:
            fixed = fixed.append_column(name, got.column(name))
        return fixed

    schema = f"n int, long double, seed int, input string, percentage double, {COLUMNS}"
    few = max(1, min(len(runs), 4 * spark.sparkContext.defaultParallelism))
    return rows.join(F.broadcast(table), ["n", "long", "seed"]).repartition(few, "run").groupBy("run").applyInArrow(run, schema)


#: What the reference reports, by name: a predicate over the mean counters of runs.  ``c(n, long, method, input, k, percentage)``
#: gives a run's means, ``g(long, method, input, column)`` a growth exponent over the sizes.
SIZES = (1000, 2000, 4000)
TOP = SIZES[-1]
CLAIMS = {
    "list slowest on random input": lambda c, g: all(c(n, x, "list").visits > 5 * c(n, x, "tree").visits for n in SIZES for x in (0.0, 0.4, 0.8)),
    "list grows quadratically": lambda c, g: all(1.9 < g(x, "list", "random", "visits") < 2.1 for x in (0.0, 0.8)),
    "tree grows nearly linearly on random input": lambda c, g: all(g(x, "tree", "random", "visits") < 1.4 for x in (0.0, 0.8)),
    "tree far slower on sorted input than on random": lambda c, g: c(TOP, 0.0, "tree", "sorted").visits > 20 * c(TOP, 0.0, "tree").visits and g(0.0, "tree", "sorted", "visits") > g(0.0, "tree", "random", "visits") + 0.25,
    "list over tree grows with size": lambda c, g: c(TOP, 0.0, "list").visits / c(TOP, 0.0, "tree").visits > 1.5 * c(SIZES[0], 0.0, "list").visits / c(SIZES[0], 0.0, "tree").visits,
    "k = 1 best on sorted input": lambda c, g: all(c(TOP, x, "sort_ktree", "sorted").visits < min(c(TOP, x, m, "sorted").visits for m in ("tree", "list")) for x in (0.0, 0.8)),
    "k = 1 after a sort needs least memory": lambda c, g: all(c(TOP, x, "sort_ktree", "sorted").peak_nodes < min(c(TOP, x, "tree", "sorted").peak_nodes, c(TOP, x, "list", "sorted").peak_nodes) for x in (0.0, 0.4, 0.8)),
    "smaller k is faster": lambda c, g: all(c(TOP, 0.0, "ktree", "nearly", a, p).visits < c(TOP, 0.0, "ktree", "nearly", b, p).visits for a, b in ((4, 40), (40, 400)) for p in (0.02, 0.08, 0.14)),
    "smaller k needs less memory": lambda c, g: all(c(TOP, 0.0, "ktree", "nearly", a, 0.08).peak_nodes < c(TOP, 0.0, "ktree", "nearly", b, 0.08).peak_nodes for a, b in ((4, 40), (40, 400))),
    "k matters more than the percentage": lambda c, g: c(TOP, 0.0, "ktree", "nearly", 400, 0.08).visits / c(TOP, 0.0, "ktree", "nearly", 4, 0.08).visits > 2 * max(c(TOP, 0.0, "ktree", "nearly", k, 0.02).visits / c(TOP, 0.0, "ktree", "nearly", k, 0.14).visits for k in (4, 40, 400)),
    "a greater percentage is faster where k is small beside the relation": lambda c, g: all(c(TOP, 0.0, "ktree", "nearly", k, a).visits > c(TOP, 0.0, "ktree", "nearly", k, b).visits for k in (4, 40) for a, b in ((0.02, 0.08), (0.08, 0.14))),
    "the percentage hardly changes memory": lambda c, g: all(abs(c(TOP, 0.0, "ktree", "nearly", k, 0.02).peak_nodes / c(TOP, 0.0, "ktree", "nearly", k, 0.14).peak_nodes - 1) < 0.15 for k in (40, 400)),
    "long-lived rows raise the memory of the k-ordered tree": lambda c, g: all(c(TOP, 0.8, "ktree", "nearly", k, 0.08).peak_nodes > c(TOP, 0.0, "ktree", "nearly", k, 0.08).peak_nodes for k in (4, 40, 400)),
    "long-lived rows slow the k-ordered tree": lambda c, g: all(c(TOP, 0.8, "ktree", "nearly", k, 0.08).visits > c(TOP, 0.0, "ktree", "nearly", k, 0.08).visits for k in (4, 40)),
    "long-lived rows leave list and tree memory alone": lambda c, g: all(abs(c(TOP, 0.8, m).peak_nodes / c(TOP, 0.0, m).peak_nodes - 1) < 0.02 for m in ("list", "tree")),
    "long-lived rows leave the time of the list alone": lambda c, g: abs(c(TOP, 0.8, "list").visits / c(TOP, 0.0, "list").visits - 1) < 0.02,
    "long-lived rows help the tree on sorted input": lambda c, g: c(TOP, 0.8, "tree", "sorted").visits < c(TOP, 0.0, "tree", "sorted").visits,
    "tree holds two nodes a boundary, list one": lambda c, g: all(abs((c(TOP, x, "tree").nodes - 1) - 2 * (c(TOP, x, "list").nodes - 1)) < 1e-6 for x in (0.0, 0.4, 0.8)),
    "tree needs the most memory": lambda c, g: all(c(TOP, x, "tree").peak_nodes >= max(c(TOP, x, "list").peak_nodes, c(TOP, x, "ktree", "nearly", 400, 0.08).peak_nodes) for x in (0.0, 0.4, 0.8)),
    "k = 1 barely below k = 4 in memory": lambda c, g: c(TOP, 0.0, "sort_ktree", "sorted").peak_nodes <= c(TOP, 0.0, "ktree", "nearly", 4, 0.08).peak_nodes < 3 * c(TOP, 0.0, "sort_ktree", "sorted").peak_nodes,
    "small relations make k costly": lambda c, g: c(SIZES[1], 0.0, "ktree", "nearly", 400, 0.08).peak_nodes / SIZES[1] > 1.5 * c(TOP, 0.0, "ktree", "nearly", 400, 0.08).peak_nodes / TOP,
    "random order within pages helps the tree on sorted input": lambda c, g: c(TOP, 0.0, "tree", "page").visits < 0.7 * c(TOP, 0.0, "tree", "sorted").visits and c(TOP, 0.0, "tree", "page").depth < c(TOP, 0.0, "tree", "sorted").depth,
    "sorting and k = 1 beats the tree on random input": lambda c, g: c(TOP, 0.0, "sort_ktree").visits + TOP * math.log2(TOP) < c(TOP, 0.0, "tree").visits,
    "a greater k gives intervals out later": lambda c, g: all(c(TOP, 0.0, "ktree", "nearly", a, 0.08).latency < c(TOP, 0.0, "ktree", "nearly", b, 0.08).latency for a, b in ((4, 40), (40, 400))),
    "95 % intervals within a tenth of the mean": lambda c, g: all(c(TOP, x, m).spread <= 0.1 for x in (0.0, 0.8) for m in ("list", "tree")),
}


def claims(spark: SparkSession, sf: str | None = None) -> DataFrame:
    """claim, holds: the reference's reported behaviour against means over three seeds of our own experiments."""
    rows = experiment(spark, grid(SIZES), sf).collect()  # a row a run
    by: dict[tuple, list] = {}
    for r in rows:
        by.setdefault((r.n, r.long, r.method, r.input, r.k, r.percentage), []).append(r)

    def c(n, long, method, order="random", k=1, percentage=0.0):
        found = by[n, long, method, order, k, percentage]
        mean = {f: sum(r[f] for r in found) / len(found) for f in ("visits", "nodes", "peak_nodes", "depth", "latency", "cpu_ms")}
        middle, half = confidence([float(r.visits) for r in found])
        return SimpleNamespace(**mean, spread=half / middle)

    g = lambda long, method, order, column: growth([(n, getattr(c(n, long, method, order), column)) for n in SIZES])
    return spark.createDataFrame([(name, bool(holds(c, g))) for name, holds in sorted(CLAIMS.items())], "claim string, holds boolean")


def node_formula(rel: IntervalRelation, method: str) -> DataFrame:
    """Nodes that theory gives: 2u + 1 for the tree, u + 1 for the list."""
    t = rel.rows().select(F.explode(F.when(F.col("e") < INF, F.array(F.col("s"), F.col("e") + 1)).otherwise(F.array("s"))).alias("t")).where("t > 0")
    u = F.countDistinct("t")
    return t.agg((2 * u + 1 if method == "tree" else u + 1).alias("nodes")).select("nodes", (F.col("nodes") * NODE_BYTES).alias("bytes"))


def _executions(spark: SparkSession) -> list:
    """All SQL executions that the session's store knows, once its listeners have caught up."""
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
    found = spark._jsparkSession.sharedState().statusStore().executionsList()
    return [found.apply(i) for i in range(found.size())]


def scans_run(run, path: str, spark: SparkSession) -> int:
    """Scans of a table's files in all that ``run()`` sets going, eager passes included; a reused exchange scans nothing again."""
    known = {e.executionId() for e in _executions(spark)}
    run()
    n = 0
    store = spark._jsparkSession.sharedState().statusStore()
    for e in _executions(spark):
        if e.executionId() in known:
            continue
        nodes = store.planGraph(e.executionId()).allNodes()
        n += sum(nodes.apply(i).name().startswith("Scan") and path in nodes.apply(i).desc() for i in range(nodes.size()))
    return n


def spark_costs(run, spark: SparkSession) -> dict[str, int]:
    """Shuffle, spill, rows, CPU and memory of the stages that ``run()`` sets going, as the engine counts them."""
    sc = spark.sparkContext
    store = sc._jsc.sc().statusStore()

    def stages():
        sc._jsc.sc().listenerBus().waitUntilEmpty()
        got = store.stageList(None, False, False, sc._gateway.new_array(sc._jvm.double, 0), None)
        return {(x.stageId(), x.attemptId()): x for x in (got.apply(i) for i in range(got.size()))}

    known = set(stages())
    run()
    new = [x for key, x in stages().items() if key not in known]
    total = lambda f: int(sum(f(x) for x in new))
    return {
        "stages": len(new), "input_rows": total(lambda x: x.inputRecords()), "shuffle_bytes": total(lambda x: x.shuffleWriteBytes()), "shuffle_rows": total(lambda x: x.shuffleWriteRecords()),
        "spill_bytes": total(lambda x: x.memoryBytesSpilled()), "cpu_ms": total(lambda x: x.executorCpuTime()) // 1_000_000, "peak_memory": int(max((x.peakExecutionMemory() for x in new), default=0)),
    }


def replication(pieces: int, rows: int) -> float:
    """Rows that shards receive for each row of the relation."""
    return pieces / rows if rows else 0.0


def growth(points: list[tuple[float, float]]) -> float:
    """Exponent of a power law through (size, cost) points, least squares on logarithms."""
    xs, ys = [math.log(x) for x, _ in points], [math.log(max(y, 1e-9)) for _, y in points]
    mx, my = sum(xs) / len(xs), sum(ys) / len(ys)
    return sum((x - mx) * (y - my) for x, y in zip(xs, ys)) / sum((x - mx) ** 2 for x in xs)


# Student's t at 95 % for 1 to 10 degrees of freedom.
T95 = (12.706, 4.303, 3.182, 2.776, 2.571, 2.447, 2.365, 2.306, 2.262, 2.228)


def confidence(values: list[float]) -> tuple[float, float]:
    """(mean, half width of its 95 % confidence interval)."""
    n, m = len(values), sum(values) / len(values)
    if n < 2:
        return m, math.inf
    sd = math.sqrt(sum((v - m) ** 2 for v in values) / (n - 1))
    return m, T95[min(n - 2, 9)] * sd / math.sqrt(n)


def noop_seconds(spark: SparkSession, df: DataFrame) -> float:
    """Wall seconds to compute a frame without keeping it."""
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began
