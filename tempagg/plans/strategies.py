"""The methods: from lifted rows (by…, s, e, states) to constant intervals (by…, iv_start, iv_end, states, shard).

Each method evaluates its input once (the two-scan method twice): what it needs again is written on the way, with the
counts, ends and quantiles observed that size and place the shards.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tempagg.functions.aggregates import STATES, filled, merged, merged_again, nothing
from tempagg.functions.model import INF
from tempagg.kernels import arrays
from tempagg.kernels.core import OrderViolation
from tempagg.operators.joins import overlap_join
from tempagg.plans.prefix import cut_points, fold, literal_array, shard_of, with_ends
from tempagg.runtime import materialize, materialize_with, ship

#: Rows of a shard aimed at, and rows below which another shard is not worth its task.
SHARD_ROWS, LEAST_ROWS = 250_000, 4_096
#: Quantiles taken of a written stage; a time-line of more shards takes a pass of its own over the instants.  A digest is as
#: exact as a sixteenth of a share asks, and no more.
SHARES = 256
#: Rows of a group up to which the SQL fold takes it.
FOLD_ROWS = 20_000
#: Boundaries of a cell of the two-scan join aimed at, and its cells at most.
CELL_BOUNDARIES, CELLS = 512, 10_000
#: Rows of a bucket list: each row passes all its elements, so a split makes one list after the other.
LIST_ROWS = 1_000


def _quantiles(t: Column) -> Column:
    return F.percentile_approx(t, [i / SHARES for i in range(1, SHARES)], 16 * SHARES)


def _spread(marks: list[int], n: int) -> list[int]:
    """About n of the marks, evenly."""
    return [marks[(i * len(marks)) // n] for i in range(1, n)] if n > 1 and marks else []


class Context:
    """What every method is told: rows with state columns, groups, the time-line's ends, and its shards.

    ``shards``: None lets the rows decide, ``SHARD_ROWS`` each.  ``max_nodes``: the nodes that the tree of a shard may have;
    shards are cut again until none has more.
    """

    def __init__(self, rows: DataFrame, states: list[str], by: list[str], lo: int = 0, hi: int = INF, shards: int | None = None, max_nodes: int | None = None):
        self.spark, self.rows, self.states, self.by, self.lo, self.hi = rows.sparkSession, rows, states, list(by), lo, hi
        self.shards, self.max_nodes = shards, max_nodes
        self._base: DataFrame | None = None
        self._facts: dict = {}
        self._cuts: list[int] | None = None
        self.late: DataFrame | None = None

    @property
    def invertible(self) -> bool:
        return all(STATES[s].invertible for s in self.states)

    @property
    def ops(self) -> str:
        missing = [s for s in self.states if STATES[s].op is None]
        if missing:
            raise ValueError(f"states {missing} run in the cover and two_scan methods only")
        return "".join(STATES[s].op for s in self.states)

    def wanted_shards(self, rows: int) -> int:
        cores = self.spark.sparkContext.defaultParallelism
        return self.shards or max(1, min(max(cores, -(-rows // SHARD_ROWS)), -(-rows // LEAST_ROWS)))

    @property
    def base(self) -> DataFrame:
        """The rows, equal intervals of a group merged, written once."""
        if self._base is None:
            after = F.when(F.col("e") < self.hi, F.col("e") + 1)
            same = self.rows.groupBy(*self.by, "s", "e").agg(*merged(self.states))
            size = F.when(F.col("e") < self.hi, F.col("e") - F.col("s") + 1)
            self._base, self._facts = materialize_with(
                same, "rows", first=F.min("s"), last=F.max(F.coalesce(after, F.col("s") + 1)), starts=F.approx_count_distinct("s"), ends=F.approx_count_distinct(after),
                open=F.count_if(F.col("e") >= self.hi),
            )
            # Observed digests would reach the driver from every task; in a pass over what is written they meet in one task.
            marks = self._base.agg(_quantiles(size).alias("sizes"), _quantiles(F.col("s")).alias("s_marks"), _quantiles(after).alias("e_marks"))
            self._facts |= marks.collect()[0].asDict()
        return self._base

    @property
    def facts(self) -> dict:
        self.base  # noqa: B018  written by then
        return self._facts

    @property
    def cuts(self) -> list[int]:
        """Starts of all shards but the first: quantiles of starts and ends together, so a shard has its share of both."""
        if self._cuts is None:
            n = self.wanted_shards(self.facts["rows"])
            marks = [self.facts["s_marks"] or [], self.facts["e_marks"] or []]
            if n > SHARES:
                share = [i / (n // 2) for i in range(1, n // 2)]
                after = F.when(F.col("e") < self.hi, F.col("e") + 1)
                marks = [x or [] for x in self.base.agg(*[F.percentile_approx(t, share, 20 * n) for t in (F.col("s"), after)]).first()]
            both = sorted(x for m in marks for x in m)  # where rows are short, their starts and ends have nearly the same quantiles
            picked = {int(x) for x in (both if n > SHARES else _spread(both, n))}
            self._cuts = sorted(x for x in picked if self.lo < x <= self.hi)
            if self.max_nodes:
                self._cuts = self._recut(self._cuts)
        return self._cuts

    def _recut(self, cuts: list[int]) -> list[int]:
        """Cut shards until none has more distinct boundaries than its tree may have nodes for (2u + 1)."""
        most = max(1, (self.max_nodes - 1) // 2)
        ends = F.when(F.col("e") < self.hi, F.array("s", F.col("e") + 1)).otherwise(F.array("s"))
        bounds = materialize(self.base.select(*self.by, F.explode(ends).alias("t")).distinct(), "bounds")
        while True:
            crowded = bounds.withColumn("shard", shard_of(F.col("t"), cuts)).groupBy(*self.by, "shard").agg(F.count("*").alias("n"), F.percentile_approx("t", [i / 16 for i in range(1, 16)], 100_000).alias("q"), F.max("t").alias("z")).where(F.col("n") > most)
            found = crowded.groupBy("shard").agg(F.max_by(F.struct("n", "q", "z"), "n").alias("x")).select("x.*").collect()  # a row a crowded shard
            if not found:
                return cuts
            more = {int(t) for r in found for t in [*_spread(sorted(set(r.q)), min(16, 2 + r.n // most)), r.z] if t > self.lo}
            if more <= set(cuts):
                raise ValueError(f"max_nodes={self.max_nodes} is too little for the boundaries of a single instant")
            cuts = sorted({*cuts, *more})

    def shard(self, t: Column) -> Column:
        return shard_of(t, self.cuts)

    def place(self, written: DataFrame, t: str, seen: dict) -> None:
        """Take cuts from the observed quantiles of written boundaries instead; from a pass over them if shards are many."""
        n = self.wanted_shards(seen["rows"])
        marks = _spread(seen["marks"] or [], n) if n <= SHARES else cut_points(written, t, n)
        self._cuts = sorted({int(x) for x in marks if self.lo < x <= self.hi})

    def origin(self) -> DataFrame:
        """The single row that makes an empty, ungrouped relation give one empty interval."""
        return self.spark.range(1).select(F.lit(self.lo).cast("long").alias("t"))

    def same(self) -> Column:
        out = F.lit(True)
        for c in self.by:
            out = out & F.col(c).eqNullSafe(F.col(f"_{c}"))
        return out

    def marked_by(self) -> list[Column]:
        return [F.col(c).alias(f"_{c}") for c in self.by]


def exchanged(df: DataFrame) -> DataFrame:
    """A side that a join may not broadcast: sorted instants and small states shrink so far in files that their size there says
    nothing of the rows, which would all pass through the driver."""
    return df.hint("merge")


def _signed(states: list[str], sign: int) -> list[Column]:
    return [(F.col(s) * sign).cast(STATES[s].kind).alias(s) for s in states]


def boundary_deltas(cx: Context) -> DataFrame:
    """by…, t, states: the net change at each boundary; the origin and cuts without change are kept."""
    zero = F.struct(F.lit(cx.lo).cast("long").alias("t"), *nothing(cx.states))
    begin = F.struct(F.col("s").alias("t"), *[F.col(s) for s in cx.states])
    end = F.struct((F.col("e") + 1).alias("t"), *_signed(cx.states, -1))
    always = [zero] if cx.by else []
    each = F.when(F.col("e") < cx.hi, F.array(*always, begin, end)).otherwise(F.array(*always, begin))
    out = cx.rows.select(*cx.by, F.explode(each).alias("d")).select(*cx.by, "d.*")
    if not cx.by:
        out = out.unionByName(cx.origin().select("t", *nothing(cx.states)))
    return out.groupBy(*cx.by, "t").agg(*merged(cx.states)).select(*cx.by, "t", *[F.col(s).cast(STATES[s].kind).alias(s) for s in cx.states])


def sweep(cx: Context) -> DataFrame:
    """Changes per boundary, combined before the shuffle and written, and a running sum over the boundaries."""
    if not cx.invertible:
        raise ValueError("the sweep needs states that can be taken away again; use cover, tree or ktree")
    deltas, seen = materialize_with(boundary_deltas(cx), "deltas", marks=_quantiles(F.col("t")))
    cx.place(deltas, "t", seen)
    return fold(deltas.withColumn("shard", cx.shard(F.col("t"))), cx.by, "t", cx.states, cx.hi)


def boundaries(cx: Context, rows: DataFrame) -> DataFrame:
    """by…, iv_start: every instant at which a constant interval starts, once."""
    always = [F.lit(cx.lo).cast("long")] if cx.by else []
    each = F.when(F.col("e") < cx.hi, F.array(*always, F.col("s"), F.col("e") + 1)).otherwise(F.array(*always, F.col("s")))
    t = rows.select(*cx.by, F.explode(each).alias("iv_start"))
    if not cx.by:
        t = t.unionByName(cx.origin().select(F.col("t").alias("iv_start")))
    return t.distinct()


def constant_intervals(cx: Context) -> DataFrame:
    """by…, iv_start, iv_end, shard: the time-line cut at every boundary."""
    return with_ends(boundaries(cx, cx.base).withColumn("shard", cx.shard(F.col("iv_start"))), cx.by, cx.hi)


def global_intervals(cx: Context) -> DataFrame:
    """Cut at the boundaries of all rows, for every group that occurs."""
    cx.shards = _cells(cx, 2 * cx.facts["rows"])
    whole = Context(cx.rows, cx.states, [], cx.lo, cx.hi, cx.shards)
    whole._base, whole._facts, whole._cuts = cx.base, cx.facts, cx.cuts
    return cx.base.select(*cx.by).distinct().crossJoin(constant_intervals(whole))  # groups x intervals is the result's own size


def _cells(cx: Context, boundaries: int) -> int:
    """Cells of the two-scan join: work within one grows with the square of its boundaries."""
    return cx.shards or max(1, min(CELLS, max(cx.spark.sparkContext.defaultParallelism, -(-boundaries // CELL_BOUNDARIES)), -(-boundaries // 16)))


def two_scan(cx: Context, algo: str = "cell", intervals: DataFrame | None = None) -> DataFrame:
    """First scan: the constant intervals; second scan: the rows that overlap each, aggregated.

    The time-line's shards are the join's cells.  A row meets the intervals of the cells that it starts and ends in one by
    one; the cells that it covers wholly take it as part of one carried state.
    """
    if intervals is None:
        found, seen = materialize_with(boundaries(cx, cx.rows), "boundaries", marks=_quantiles(F.col("iv_start")))  # the first scan ends here
        cx.shards = _cells(cx, seen["rows"])
        cx.place(found, "iv_start", seen)
        iv = materialize(with_ends(found.withColumn("shard", cx.shard(F.col("iv_start"))), cx.by, cx.hi), "intervals")
    else:
        iv = materialize(intervals, "intervals")
    if algo == "nlj":
        rows = cx.rows.select(*cx.marked_by(), "s", "e", *cx.states)
        pairs = overlap_join(iv, rows, "iv_start", "iv_end", "s", "e", [(c, f"_{c}") for c in cx.by], algo=algo)
        sums = pairs.groupBy(*cx.by, "iv_start").agg(*merged(cx.states)).select(*cx.marked_by(), F.col("iv_start").alias("_iv"), *cx.states)
        return exchanged(iv).join(sums, (F.col("iv_start") == F.col("_iv")) & cx.same(), "left").select(*cx.by, "iv_start", "iv_end", *filled(cx.states), "shard")
    pieces = route(cx, iv.select(*cx.by, "shard").distinct()).where("kind <> 1")  # each cell with intervals has its carried state among them
    pieces = pieces.groupBy(*cx.by, "shard", "s", "e").agg(*merged_again(cx.states)).select(*cx.marked_by(), F.col("shard").alias("_shard"), "s", "e", *cx.states)
    met = exchanged(iv).join(exchanged(pieces), (F.col("shard") == F.col("_shard")) & cx.same() & F.col("iv_start").between(F.col("s"), F.col("e")))
    return met.groupBy(*cx.by, "iv_start", "iv_end", "shard").agg(*merged_again(cx.states)).select(*cx.by, "iv_start", "iv_end", *cx.states, "shard")


def _blocks(levels: int) -> Column:
    """Blocks of the columns _a, _b (half-open, from 0) as an array of (level, block); none is longer than the row."""
    return F.expr(
        f"""filter(flatten(transform(sequence(0, least({levels}, length(bin(_b - _a)) - 1)), l -> array(
            if(shiftright(_a + shiftleft(1L, l) - 1, l) < shiftright(_b, l) and shiftright(_a + shiftleft(1L, l) - 1, l) % 2 = 1,
               named_struct('level', l, 'block', shiftright(_a + shiftleft(1L, l) - 1, l)), null),
            if(shiftright(_a + shiftleft(1L, l) - 1, l) < shiftright(_b, l) and shiftright(_b, l) % 2 = 1,
               named_struct('level', l, 'block', shiftright(_b, l) - 1), null)))), x -> x is not null)"""
    )


def _ancestors(levels: int) -> Column:
    """All blocks that hold the instant _t."""
    return F.expr(f"transform(sequence(0, {levels}), l -> named_struct('level', l, 'block', shiftright(_t, l)))")


def _look_up(leaves: DataFrame, blocks: DataFrame, keys: list[str], by: list[str], states: list[str], levels: int) -> DataFrame:
    """keys…, states: what the blocks above each leaf (column _t, within by) hold, merged."""
    up = leaves.select(*keys, F.explode(_ancestors(levels)).alias("x")).select(*keys, F.col("x.level").alias("level"), F.col("x.block").alias("block"))
    held = blocks.select(*[F.col(c).alias(f"_{c}") for c in by], F.col("level").alias("_level"), F.col("block").alias("_block"), *states)
    same = (F.col("level") == F.col("_level")) & (F.col("block") == F.col("_block"))
    for c in by:
        same = same & F.col(c).eqNullSafe(F.col(f"_{c}"))
    return up.join(held, same).groupBy(*keys).agg(*merged_again(states))


def cover(cx: Context) -> DataFrame:
    """Rows kept at aligned blocks of the time-line, boundaries merging the blocks above them: any mergeable state."""
    rows, facts = cx.base, cx.facts
    low, high = facts["first"] or 0, facts["last"] or 1
    levels = max(1, (high - low).bit_length())
    cap = 1 << levels
    placed = rows.withColumns({"_a": F.col("s") - low, "_b": F.when(F.col("e") >= low + cap - 1, F.lit(cap).cast("long")).otherwise(F.col("e") - low + 1)})
    blocks = placed.select(*cx.by, F.explode(_blocks(levels)).alias("x"), *cx.states).select(*cx.by, "x.level", "x.block", *cx.states).groupBy(*cx.by, "level", "block").agg(*merged_again(cx.states))
    blocks, held = materialize_with(blocks, "blocks", levels=F.collect_set("level"))
    used = sorted(held["levels"] or [0])  # only levels that hold a block are looked up
    iv = materialize(constant_intervals(cx), "intervals")
    leaves = iv.withColumn("_t", F.col("iv_start") - low).where("_t >= 0")
    got = _look_up_levels(leaves, blocks, [*cx.by, "iv_start"], cx.by, cx.states, used)
    renamed = got.select(*cx.marked_by(), F.col("iv_start").alias("_iv"), *cx.states)
    return exchanged(iv).join(exchanged(renamed), (F.col("iv_start") == F.col("_iv")) & cx.same(), "left").select(*cx.by, "iv_start", "iv_end", *filled(cx.states), "shard")


def _look_up_levels(leaves: DataFrame, blocks: DataFrame, keys: list[str], by: list[str], states: list[str], used: list[int]) -> DataFrame:
    at = F.transform(F.array(*[F.lit(x) for x in used]), lambda x: F.struct(x.alias("level"), F.call_function("shiftright", F.col("_t"), x).alias("block")))
    up = leaves.select(*keys, F.explode(at).alias("x")).select(*keys, F.col("x.level").alias("level"), F.col("x.block").alias("block"))
    held = blocks.select(*[F.col(c).alias(f"_{c}") for c in by], F.col("level").alias("_level"), F.col("block").alias("_block"), *states)
    same = (F.col("level") == F.col("_level")) & (F.col("block") == F.col("_block"))
    for c in by:
        same = same & F.col(c).eqNullSafe(F.col(f"_{c}"))
    return up.join(exchanged(held), same).groupBy(*keys).agg(*merged_again(states))


def merge_partials(parts: DataFrame, cx: Context) -> DataFrame:
    """Partial intervals with states (by…, s, e, states) are rows themselves: aggregate them again."""
    again = Context(parts, cx.states, cx.by, cx.lo, cx.hi, cx.shards)
    return sweep(again) if cx.invertible else cover(again)


# --- kernels in splits and shards ---------------------------------------------------------------------------------


def _schema(cx: Context, *cols: str) -> str:
    kinds = {f.name: f.dataType.simpleString() for f in cx.rows.schema}
    return ", ".join([*(f"`{c}` {kinds[c]}" for c in cx.by), *cols, *(f"{s} {STATES[s].kind}" for s in cx.states)])


def _arrow(cx: Context, fields: list[tuple[str, pa.DataType]]) -> pa.Schema:
    from pyspark.sql.pandas.types import to_arrow_type

    kinds = {f.name: to_arrow_type(f.dataType) for f in cx.rows.schema}
    state = lambda s: pa.decimal128(38, 0) if STATES[s].kind.startswith("decimal") else pa.int64()
    return pa.schema([*((c, kinds[c]) for c in cx.by), *fields, *((s, state(s)) for s in cx.states)])


def _codes(batch, keys: list[str]) -> np.ndarray:
    """A number for each row, equal where all key columns are, nulls among them."""
    code = np.zeros(len(batch), np.int64)
    for c in keys:
        col = batch.column(c)
        col = col.combine_chunks() if isinstance(col, pa.ChunkedArray) else col
        ids = col.dictionary_encode(null_encoding="encode").indices.to_numpy(zero_copy_only=False)
        code = np.unique(code * (int(ids.max(initial=0)) + 1) + ids, return_inverse=True)[1]
    return code


def _numbers(batch, name: str) -> np.ndarray:
    col = batch.column(name)
    return (col.combine_chunks() if isinstance(col, pa.ChunkedArray) else col).to_numpy(zero_copy_only=False)


class _Out:
    """Rows of one or more groups on their way to Arrow batches."""

    def __init__(self, schema: pa.Schema, ops: str, keys: int):
        self.schema, self.ops, self.keys, self.held, self.n = schema, ops, keys, [], 0

    def add(self, key: tuple, fixed: list[np.ndarray], cols: list[np.ndarray]) -> None:
        if len(fixed[0]):
            self.held.append((key, fixed, cols))
            self.n += len(fixed[0])

    def batch(self) -> pa.RecordBatch:
        many = [len(f[0]) for _, f, _ in self.held]
        out = []
        for i, field in enumerate(list(self.schema)[: self.keys]):
            out.append(pa.concat_arrays([pa.array([k[i]] * n, field.type) for (k, _, _), n in zip(self.held, many)]) if self.held else pa.array([], field.type))
        fixed = list(self.schema)[self.keys : len(self.schema) - len(self.ops)]
        for i, field in enumerate(fixed):
            out.append(pa.array(np.concatenate([f[i] for _, f, _ in self.held]) if self.held else [], field.type))
        kinds = [f.type for f in list(self.schema)[len(self.schema) - len(self.ops) :]]
        if self.held:
            out += arrays.arrow(self.ops, [np.concatenate(c) for c in zip(*[c for _, _, c in self.held])], kinds)
        else:
            out += [pa.array([], k) for k in kinds]
        self.held, self.n = [], 0
        return pa.RecordBatch.from_arrays(out, schema=self.schema)


def _split_kernel(kind: str, by: list[str], states: list[str], ops: str, lo: int, hi: int, schema: pa.Schema, k: int, tight: bool, on_violation: str):
    """Partial intervals of a split, rows in their order there; empty intervals are left out: no cut is lost by it."""

    def run(batches: Iterator[pa.RecordBatch]):
        out, tools = _Out(schema, ops, len(by)), {}

        def give(key, s, e, cols, late=False):
            some = cols[0] > 0  # the row count comes first among the states
            out.add(key, [s[some], e[some], np.full(int(some.sum()), late)], [c[some] for c in cols])

        def listed(key, t):
            starts, held = t.rows()
            give(key, starts, np.concatenate([starts[1:] - 1, [hi]]), held)

        for b in batches:
            code = _codes(b, by)
            s, e = _numbers(b, "s").astype(np.int64), _numbers(b, "e").astype(np.int64)
            cols = arrays.columns(ops, [b.column(c) for c in states])
            names = [b.column(c) for c in by]
            for g in range(int(code.max(initial=-1)) + 1):
                at = np.flatnonzero(code == g)
                key = tuple(c[int(at[0])].as_py() for c in names)
                t = tools.get(key)
                if t is None:
                    t = tools[key] = arrays.KTree(k, ops, lo, hi, tight=tight) if kind == "ktree" else arrays.BucketList(ops, lo, hi, cols)
                if kind == "list":
                    for x, y, z in zip(s[at].tolist(), e[at].tolist(), zip(*[c[at] for c in cols])):
                        if t.rows_in == LIST_ROWS:
                            listed(key, t)
                            t = tools[key] = arrays.BucketList(ops, lo, hi, cols)
                        t.add(x, y, z)
                    continue
                late = t.late(s[at])
                if late.any():
                    if on_violation == "raise":
                        raise OrderViolation(f"a row starts at {int(s[at][late][0])}, before what {k}-ordered input allows; declare a greater k or choose on_violation")
                    bad = at[late]
                    give(key, s[bad], e[bad], [c[bad] for c in cols], late=True)
                    at = at[~late]
                done = t.feed(s[at], e[at], [c[at] for c in cols])
                if done:
                    give(key, *done)
            if out.n > 50_000:
                yield out.batch()
        for key, t in tools.items():
            if kind == "ktree":
                give(key, *t.finish())
            else:
                listed(key, t)
        yield out.batch()

    return run


def by_split(cx: Context, kind: str, k: int = 1, tight: bool = False, on_violation: str = "raise") -> DataFrame:
    """A kernel on each split of the rows as they lie, then a merge of the partial intervals.

    ``on_violation`` (rows that prove the input not k-ordered): "raise"; "repair", which hands them to the merge as partial
    intervals of their own, so the result is that of all rows; or "dead_letter", which leaves them out and in ``cx.late``.
    """
    ship(cx.spark)
    schema = _arrow(cx, [("s", pa.int64()), ("e", pa.int64()), ("late", pa.bool_())])
    fn = _split_kernel(kind, cx.by, cx.states, cx.ops, cx.lo, cx.hi, schema, k, tight, on_violation)
    parts = cx.rows.select(*cx.by, "s", "e", *cx.states).mapInArrow(fn, _schema(cx, "s bigint", "e bigint", "late boolean"))
    if on_violation == "dead_letter":
        parts = materialize(parts, "parts")
        cx.late = parts.where("late").drop("late")
        parts = parts.where("not late")
    return merge_partials(parts.drop("late"), cx)


def route(cx: Context, touched: DataFrame | None = None) -> DataFrame:
    """by…, shard, kind, s, e, real, states: what each shard's kernel needs.

    Kind 0 brings the state of the rows that cover the whole shard, for shards that something starts or ends in and for the
    first of each group (in the others no interval starts); 1 marks a cut at the shard's start; 2 is a piece of a row, clipped to its first or last shard.  ``real``: the piece
    starts where its row does.  ``touched``: the (by…, shard) that get a state of kind 0, instead of these.
    """
    starts, ends = [cx.lo, *cx.cuts], [*(c - 1 for c in cx.cuts), cx.hi]
    pick = lambda xs, i: F.element_at(literal_array(xs), i + 1)
    rows = cx.base.withColumns({"_s": cx.shard(F.col("s")), "_e": cx.shard(F.col("e"))})
    piece = lambda shard, s, e, kind, real: F.struct(shard.alias("shard"), F.lit(kind).alias("kind"), s.alias("s"), e.alias("e"), F.lit(real).alias("real"))
    none = F.lit(None)
    one = F.col("_s") == F.col("_e")
    after = F.when(F.col("e") < cx.hi, cx.shard(F.when(F.col("e") < cx.hi, F.col("e") + 1)))
    parts = F.filter(
        F.array(
            piece(F.col("_s"), F.col("s"), F.when(one, F.col("e")).otherwise(pick(ends, F.col("_s"))), 2, True),
            F.when(~one, piece(F.col("_e"), pick(starts, F.col("_e")), F.col("e"), 2, False)).otherwise(none),
            F.when(after > F.col("_e"), piece(after, F.col("e") + 1, F.col("e") + 1, 1, True)).otherwise(none),
        ),
        lambda x: x.isNotNull(),
    )
    pieces = rows.select(*cx.by, F.explode(parts).alias("p"), *cx.states).select(*cx.by, "p.*", *cx.states)
    if cx.max_nodes:  # pieces made equal by clipping are one, so a shard has no more than its boundaries allow
        pieces = pieces.groupBy(*cx.by, "shard", "kind", "s", "e").agg(F.bool_or("real").alias("real"), *merged_again(cx.states))
    levels = max(1, len(starts).bit_length())
    inner = rows.where("_e - _s > 1").withColumns({"_a": (F.col("_s") + 1).cast("long"), "_b": F.col("_e").cast("long")})
    blocks = inner.select(*cx.by, F.explode(_blocks(levels)).alias("x"), *cx.states).select(*cx.by, "x.level", "x.block", *cx.states).groupBy(*cx.by, "level", "block").agg(*merged_again(cx.states))
    if touched is None:
        groups = cx.base.select(*cx.by).distinct() if cx.by else cx.spark.range(1).select()
        touched = pieces.select(*cx.by, "shard").unionByName(groups.select(*cx.by, F.lit(0).alias("shard"))).distinct()
    skeleton = touched.withColumn("_t", F.col("shard").cast("long"))
    held = _look_up(skeleton, blocks, [*cx.by, "shard"], cx.by, cx.states, levels).select(*cx.marked_by(), F.col("shard").alias("_shard"), *cx.states)
    carry = skeleton.join(held, (F.col("shard") == F.col("_shard")) & cx.same(), "left").select(*cx.by, "shard", *filled(cx.states))
    carry = carry.select(*cx.by, F.col("shard").cast("int").alias("shard"), F.lit(0).alias("kind"), pick(starts, F.col("shard")).alias("s"), pick(ends, F.col("shard")).alias("e"), F.lit(False).alias("real"), *cx.states)
    return pieces.unionByName(carry)


def _shard_kernel(by: int, states: list[str], ops: str, starts: list[int], ends: list[int], schema: pa.Schema, order: str, seed: int, page: int, max_nodes: int | None):
    def run(key, table):
        key = tuple(x.as_py() for x in key)
        lo, hi = starts[key[-1]], ends[key[-1]]
        kind, s, e, real = (_numbers(table, c) for c in ("kind", "s", "e", "real"))
        cols = arrays.columns(ops, [table.column(c) for c in states])
        root, piece = np.flatnonzero(kind == 0), np.flatnonzero(kind == 2)
        if order == "page_random":
            rng = np.random.default_rng(seed)
            piece = np.concatenate([rng.permutation(piece[at : at + page]) for at in range(0, len(piece), page)] or [piece])
        made = bool((real & (s == lo) & (kind != 0)).any()) or key[-1] == 0  # a row, or the origin, starts with the shard
        at, held, nodes, _ = arrays.tree(ops, s[piece].astype(np.int64), e[piece].astype(np.int64), [c[piece] for c in cols], lo, hi, [c[root[0]] for c in cols] if len(root) else None, "balanced" if order == "balanced" else "arrival")
        if max_nodes and nodes > max(max_nodes, 3):
            raise MemoryError(f"a shard's tree has {nodes} nodes, more than max_nodes={max_nodes}")
        out = _Out(schema, ops, by + 1)
        keep = np.ones(len(at), bool)
        keep[0] = made
        out.add(key, [at[keep]], [c[keep] for c in held])
        return pa.Table.from_batches([out.batch()])

    return run


def by_shard(cx: Context, order: str = "arrival", seed: int = 0, page: int = 4096) -> DataFrame:
    """The tree in each time shard, its root loaded with the rows that cover the shard; seams no row made are healed."""
    ship(cx.spark)
    schema = _arrow(cx, [("shard", pa.int32()), ("iv_start", pa.int64())])
    fn = _shard_kernel(len(cx.by), cx.states, cx.ops, [cx.lo, *cx.cuts], [*(c - 1 for c in cx.cuts), cx.hi], schema, order, seed, page, cx.max_nodes)
    out = route(cx).groupBy(*cx.by, "shard").applyInArrow(fn, _schema(cx, "shard int", "iv_start bigint"))
    out = materialize(out, "shards")  # read twice below; the kernels run once
    return with_ends(out, cx.by, cx.hi).select(*cx.by, "iv_start", "iv_end", *cx.states, "shard")


def sorted_ktree(cx: Context, k: int = 1, tight: bool = False) -> DataFrame:
    """Shards sorted by start and end, then the k-ordered tree as a stream: memory holds live rows, not the shard."""
    ship(cx.spark)
    schema = _arrow(cx, [("shard", pa.int32()), ("iv_start", pa.int64())])
    by, states, ops = cx.by, cx.states, cx.ops
    lo, hi = [cx.lo, *cx.cuts], [*(c - 1 for c in cx.cuts), cx.hi]

    def run(batches: Iterator[pa.RecordBatch]):
        out, tree, now, made = _Out(schema, ops, len(by) + 1), None, None, False

        def give(starts, cols):
            keep = (starts != lo[now[-1]]) | made
            out.add(now, [starts[keep]], [c[keep] for c in cols])

        def close():
            if tree is not None:
                starts, _, cols = tree.finish()
                give(starts, cols)

        for b in batches:
            code = _codes(b, [*by, "shard"])
            edges = [0, *(np.flatnonzero(np.diff(code)) + 1).tolist(), len(code)] if len(code) else [0]
            kind, s, e, real = (_numbers(b, c) for c in ("kind", "s", "e", "real"))
            cols = arrays.columns(ops, [b.column(c) for c in states])
            names = [b.column(c) for c in (*by, "shard")]
            for x, y in zip(edges, edges[1:]):
                key = tuple(c[x].as_py() for c in names)
                if key != now:
                    close()
                    now, made = key, key[-1] == 0
                    tree = arrays.KTree(k, ops, lo[key[-1]], hi[key[-1]], [c[x] for c in cols] if kind[x] == 0 else None, tight)
                at = np.arange(x, y)
                made = made or bool((real[at] & (s[at] == lo[key[-1]]) & (kind[at] != 0)).any())
                at = at[kind[at] == 2]
                done = tree.feed(s[at].astype(np.int64), e[at].astype(np.int64), [c[at] for c in cols]) if len(at) else None
                if done:
                    give(done[0], done[2])
            if out.n > 50_000:
                yield out.batch()
        close()
        yield out.batch()

    cols = [*cx.by, "shard", "kind", "s", "e", "real", *cx.states]
    laid = route(cx).select(*cols).repartition(*cx.by, "shard").sortWithinPartitions(*cx.by, "shard", F.when(F.col("kind") == 0, 0).otherwise(1), F.when(F.col("kind") == 0, F.lit(cx.lo)).otherwise(F.col("s")), F.when(F.col("kind") == 1, 0).otherwise(1), "e")
    out = materialize(laid.mapInArrow(run, _schema(cx, "shard int", "iv_start bigint")), "shards")  # read twice below; the kernels run once
    return with_ends(out, cx.by, cx.hi).select(*cx.by, "iv_start", "iv_end", *cx.states, "shard")


def list_fold(cx: Context) -> DataFrame:
    """The bucket list as one SQL fold a group: rows go through a list of elements (start, end, states), each split and updated.

    For groups of few rows (FOLD_ROWS at most, after equal intervals are merged): the list of a group is one value.
    """
    join = {"+": "el.{0} + x.{0}", "<": "least(el.{0}, x.{0})", ">": "greatest(el.{0}, x.{0})", "|": "coalesce(el.{0} | x.{0}, el.{0}, x.{0})"}
    keep = ", ".join(f"'{s}', el.{s}" for s in cx.states)
    grown = ", ".join(f"'{s}', {join[o].format(s)}" + (f" :: {STATES[s].kind}" if STATES[s].kind.startswith("decimal") else "") for s, o in zip(cx.states, cx.ops))
    none = ", ".join(f"'{s}', cast({'null' if STATES[s].empty is None else STATES[s].empty} as {STATES[s].kind})" for s in cx.states)
    rows = cx.base
    groups = rows.groupBy(*cx.by).agg(F.count("*").alias("_n"), F.collect_list(F.struct("s", "e", *cx.states)).alias("r")) if cx.by else rows.agg(F.count("*").alias("_n"), F.collect_list(F.struct("s", "e", *cx.states)).alias("r"))
    most = (rows.groupBy(*cx.by).agg(F.count("*").alias("n")).agg(F.max("n")).first()[0] or 0) if cx.by else cx.facts["rows"]
    if most > FOLD_ROWS:
        raise ValueError(f"the SQL fold takes groups of up to {FOLD_ROWS} intervals, here is one of {most}; use list")
    folded = F.expr(
        f"""aggregate(r, array(named_struct('a', {cx.lo}L, 'b', {cx.hi}L, {none})), (acc, x) -> flatten(transform(acc, el ->
            if(x.s > el.b or x.e < el.a, array(el), filter(array(
                if(x.s > el.a, named_struct('a', el.a, 'b', x.s - 1, {keep}), null),
                named_struct('a', greatest(el.a, x.s), 'b', least(el.b, x.e), {grown}),
                if(x.e < el.b, named_struct('a', if(x.e < el.b, x.e + 1, x.e), 'b', el.b, {keep}), null)), y -> y is not null)))))"""
    )
    out = groups.select(*cx.by, F.explode(folded).alias("x"))
    return out.select(*cx.by, F.col("x.a").alias("iv_start"), F.col("x.b").alias("iv_end"), *[F.col(f"x.{s}").alias(s) for s in cx.states], F.lit(0).alias("shard"))


def shard_costs(cx: Context, kind: str = "tree") -> DataFrame:
    """by…, shard, rows, nodes, visits: what the tree ("tree", "balanced") or the list ("list") of each shard holds and does."""
    ship(cx.spark)
    starts, ends, ops, states = [cx.lo, *cx.cuts], [*(c - 1 for c in cx.cuts), cx.hi], cx.ops, cx.states
    schema = pa.schema([*(f for f in _arrow(cx, []) if f.name in cx.by), ("shard", pa.int32()), ("rows", pa.int64()), ("nodes", pa.int64()), ("visits", pa.int64())])

    def run(key, table):
        shard = key[-1].as_py()
        what, s, e = (_numbers(table, c) for c in ("kind", "s", "e"))
        at = what == 2
        s, e, cols = s[at].astype(np.int64), e[at].astype(np.int64), [c[at] for c in arrays.columns(ops, [table.column(c) for c in states])]
        if kind == "list":
            held = arrays.BucketList(ops, starts[shard], ends[shard], cols)
            for x, y, z in zip(s.tolist(), e.tolist(), zip(*cols)):
                held.add(x, y, z)
            nodes, visits = held.n, held.visits
        else:
            _, _, nodes, visits = arrays.tree(ops, s, e, cols, starts[shard], ends[shard], None, "balanced" if kind == "balanced" else "arrival")
        return pa.Table.from_arrays([pa.array([x], f.type) for x, f in zip([*(k.as_py() for k in key), len(s), nodes, visits], schema)], schema=schema)

    kinds = {f.name: f.dataType.simpleString() for f in cx.rows.schema}
    return route(cx).groupBy(*cx.by, "shard").applyInArrow(run, ", ".join([*(f"`{c}` {kinds[c]}" for c in cx.by), "shard int, rows long, nodes long, visits long"]))
