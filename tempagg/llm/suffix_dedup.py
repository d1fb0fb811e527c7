"""Removal of long repeated byte strings by a distributed merge sort of suffixes.

A byte goes when it lies in a ``span``-byte string that also starts anywhere else in the corpus.  Sorting every
suffix of 100 TB is out of reach, so the sort is confined to the suffixes that can matter:

1. *Anchors.*  Of the grams (``gram`` bytes) of each ``span``-byte window the one of least hash is the window's anchor,
   the leftmost on ties.  The choice depends on the window's bytes alone, so two equal windows have anchors at the
   same offset; about 2 positions in ``span - gram`` are anchors.
2. *Duplicate detection.*  Anchors whose gram hash occurs once cannot lie in a repeat and are not exchanged further
   (the distinguishing-prefix idea of string merge sorts).
3. *Whole contexts.*  The context of an anchor holds every window it can be the anchor of.  Contexts that occur twice
   are settled by counting; copies never meet in one task.
4. *Merge sort.*  One representative of each remaining distinct context is written into sorted, front-coded runs
   (shared prefix length + rest) of suffixes, exchanged, and merged by a loser tree that carries common-prefix lengths
   and so never compares known prefixes again.  Neighbours' prefix lengths give the groups and bound the windows of
   each that can repeat; equality of the remaining windows is settled inside the group.
5. *Crowded grams.*  A gram with more than ``crowd`` distinct contexts meets in no task.  Windows are taken in chunks of
   neighbouring offsets.  A chunk whose whole extent occurs twice is settled by counting; of the others, with one
   representative of each settled extent, those whose common core occurs once drop out; the windows of the rest are counted
   by hash.  Counts are combined before they are exchanged.

Equality is judged on 128 hash bits (two independent 64-bit hashes) in steps 2, 3 and 5.
"""

from __future__ import annotations

import hashlib
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tempagg.runtime import materialize, materialize_bucketed, ship

SPAN, GRAM = 200, 32
_BASE = np.uint64(0x9E3779B97F4A7C15)  # odd, hence invertible modulo 2^64
_CHUNK = 1 << 20
_RUN_BYTES = 8 << 20
CROWD = 16_384  # distinct contexts of a gram that one task settles; its arrays take some 5 KB each


@lru_cache(maxsize=1)
def _table() -> np.ndarray:
    return np.random.default_rng(20240229).integers(0, 1 << 63, 512, dtype=np.int64).astype(np.uint64) * np.uint64(2) + np.uint64(1)


_POW: dict[str, np.ndarray] = {}


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the base and of its inverse, at least n of each (kept per process)."""
    if "p" not in _POW or len(_POW["p"]) < n:
        size = max(n, _CHUNK + 65536)
        inv = np.uint64(pow(int(_BASE), -1, 1 << 64))
        step = np.full(size, _BASE)
        back = np.full(size, inv)
        step[0] = back[0] = 1
        with np.errstate(over="ignore"):
            _POW["p"], _POW["i"] = np.multiply.accumulate(step), np.multiply.accumulate(back)
    return _POW["p"][:n], _POW["i"][:n]


def _mix(x: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(31))) * np.uint64(0x7FB5D329728EA185)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x81DADEF4BC2DD44D)
        return x ^ (x >> np.uint64(33))


def _prefix(raw: np.ndarray, half: int = 0) -> np.ndarray:
    """Prefix sums of byte codes times powers; a substring's hash is a difference of two, shifted back."""
    p, _ = _powers(len(raw))
    out = np.empty(len(raw) + 1, np.uint64)
    out[0] = 0
    with np.errstate(over="ignore"):
        np.cumsum(_table()[half * 256 : half * 256 + 256][raw] * p, out=out[1:])
    return out


def anchors(raw: np.ndarray, ends: np.ndarray, span: int = SPAN, gram: int = GRAM):
    """Anchors of texts laid end to end in ``raw``: (position, gram hash, context hash) arrays.

    ``ends`` has each text's end.  No window crosses an end.
    """
    n = len(raw)
    none = np.empty(0, np.int64), np.empty(0, np.uint64), np.empty(0, np.uint64)
    if n < span:
        return none
    starts = np.concatenate([[0], ends[:-1]])
    s = _prefix(raw)
    _, inv = _powers(n)
    with np.errstate(over="ignore"):
        h = _mix((s[gram:] - s[:-gram]) * inv[: n - gram + 1])
    width = span - gram + 1
    bits = max(24, int(n).bit_length())
    low = np.uint64((1 << bits) - 1)
    key = (h & ~low) | np.arange(len(h), dtype=np.uint64)
    pad = -len(key) % width
    tiles = np.concatenate([key, np.full(pad, np.uint64(0xFFFFFFFFFFFFFFFF))]).reshape(-1, width)
    left = np.minimum.accumulate(tiles, axis=1).ravel()
    right = np.minimum.accumulate(tiles[:, ::-1], axis=1)[:, ::-1].ravel()
    m = n - span + 1
    least = np.minimum(right[:m], left[width - 1 : width - 1 + m]) & low
    long = ends - starts >= span
    valid = np.zeros(m + 1, np.int32)
    np.add.at(valid, starts[long], 1)
    np.add.at(valid, ends[long] - span + 1, -1)
    least = least[np.cumsum(valid[:-1]) > 0].astype(np.int64)
    if not len(least):
        return none
    at = least[np.concatenate([[True], least[1:] != least[:-1]])]
    doc = np.searchsorted(ends, at, side="right")
    a, b = np.maximum(at - (span - gram), starts[doc]), np.minimum(at + span, ends[doc])
    t = _prefix(raw, 1)
    with np.errstate(over="ignore"):
        k = _mix((t[b] - t[a]) * inv[a] + ((at - a).astype(np.uint64) << np.uint64(20)) + (b - at).astype(np.uint64))
    return at, h[at], k


def _slices(batches, rows: int = 256):
    """Batches of a few rows, so that only their texts are Python objects at once."""
    for batch in batches:
        for at in range(0, len(batch), rows):
            yield batch.slice(at, rows)


def _texts(batches, extra: tuple[str, ...] = ()):
    """(ids, texts as bytes, extra columns) of about _CHUNK bytes each; null texts are empty."""
    for batch in _slices(batches):
        ids, texts = batch.column("doc_id").to_pylist(), batch.column("text").to_pylist()
        rest = [batch.column(c).to_pylist() for c in extra]
        i = 0
        while i < len(ids):
            j, size, part = i, 0, []
            while j < len(ids) and (j == i or size < _CHUNK):
                part.append((texts[j] or "").encode("utf-8", "surrogatepass"))
                size += len(part[-1])
                j += 1
            yield ids[i:j], part, [c[i:j] for c in rest]
            i = j


def _anchor_rows(span: int, gram: int):
    def run(batches):
        for ids, part, _ in _texts(batches):
            ends = np.cumsum([len(x) for x in part])
            at, g, k = anchors(np.frombuffer(b"".join(part), np.uint8), ends, span, gram)
            doc = np.searchsorted(ends, at, side="right")
            begin = np.concatenate([[0], ends[:-1]])
            ids = np.array(ids, np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(g.view(np.int64)), pa.array(k.view(np.int64)), pa.array(ids[doc]), pa.array((at - begin[doc]).astype(np.int32))], names=["g", "k", "doc_id", "pos"])

    return run


# --- front-coded runs ---------------------------------------------------------------------------------------


def common(a: bytes, b: bytes, start: int = 0) -> int:
    """Length of the common prefix of a and b, known to be at least ``start``."""
    hi = min(len(a), len(b))
    if a[start:hi] == b[start:hi]:
        return hi
    lo, step = start, 8
    while a[lo : lo + step] == b[lo : lo + step]:
        lo += step
        step *= 2
    hi = min(hi, lo + step)
    while lo < hi:
        mid = (lo + hi) // 2
        if a[lo : mid + 1] == b[lo : mid + 1]:
            lo = mid + 1
        else:
            hi = mid
    return lo


def front_code(items: list[tuple]) -> tuple[list[int], bytes, list[int]]:
    """Sorted (suffix, …) items as shared prefix lengths, the rests in one string, and the rests' lengths."""
    shared, rests, before = [], [], b""
    for it in items:
        n = common(before, it[0])
        shared.append(n)
        rests.append(it[0][n:])
        before = it[0]
    return shared, b"".join(rests), [len(r) for r in rests]


def _decode(shared, rest: bytes, sizes):
    before, at = b"", 0
    for n, m in zip(shared, sizes):
        before = before[:n] + rest[at : at + m]
        at += m
        yield before, n


def merge_runs(runs: list):
    """Merge front-coded runs: yields (suffix, prefix shared with the one before, run, index in run).

    A loser tree whose nodes remember each loser's common prefix with the string that beat it.  Of two
    contenders measured against the same winner the one sharing more is the smaller; only on equality are bytes read,
    from the shared length on.
    """
    k = 1
    while k < max(1, len(runs)):
        k *= 2
    its = [_decode(*r) for r in runs]
    heads: list = [None] * k
    share, index = [0] * k, [-1] * k

    def step(i):
        nxt = next(its[i], None) if i < len(its) else None
        index[i] += 1
        heads[i], share[i] = (None, -1) if nxt is None else nxt

    def play(a, b):
        """(winner, loser) of two contenders; the loser's share becomes that with the winner."""
        if heads[a] is None:
            return b, a
        if heads[b] is None or share[a] > share[b]:
            return a, b
        if share[b] > share[a]:
            return b, a
        n = common(heads[a], heads[b], share[a])
        first = heads[a][n : n + 1] <= heads[b][n : n + 1]
        w, x = (a, b) if first else (b, a)
        share[x] = n
        return w, x

    for i in range(k):
        step(i)
        share[i] = min(share[i], 0)
    tree = [0] * k
    win = list(range(k)) if k > 1 else [0]
    lower = k // 2
    while len(win) > 1:
        up = []
        for i in range(0, len(win), 2):
            w, x = play(win[i], win[i + 1])
            tree[lower + i // 2] = x
            up.append(w)
        win, lower = up, lower // 2
    w = win[0]
    while heads[w] is not None:
        yield heads[w], share[w], w, index[w]
        step(w)
        at = (w + k) // 2
        while at >= 1 and k > 1:
            w, tree[at] = play(w, tree[at])
            at //= 2


RUN = "part int, shared binary, sizes binary, rest binary, lefts binary, left_sizes binary, docs binary, places binary"
CHUNKS = "doc_id long, pos int, at int, body binary, chunks array<struct<lo:int,hi:int,extent:binary,core:binary>>"
STEP = 13


def chunked(d: int, raw: bytes, p: int, span: int, gram: int) -> tuple:
    """The context of an anchor of a crowded gram, as a row of CHUNKS; offsets count the bytes before the anchor."""
    width = span - gram
    least, most = max(0, p + span - len(raw)), min(width, p)
    out = []
    for first in range(least - least % STEP, most + 1, STEP):
        last = min(first + STEP - 1, width)
        lo, hi = max(first, least), min(last, most)
        extent = hashlib.blake2b(raw[p - hi : p + span - lo], digest_size=16, key=b"%d,%d" % (lo, hi)).digest()
        core = hashlib.blake2b(raw[p - first : p + span - last], digest_size=16, key=b"%d" % first).digest()
        out.append((lo, hi, extent, core))
    return d, p, most, raw[p - most : p + span - least], out


def _run_rows(parts: int, span: int, gram: int):
    """Task side: contexts of representatives as sorted front-coded runs, one row per run and part; of crowded grams, chunks."""
    chunk = pa.struct([("lo", pa.int32()), ("hi", pa.int32()), ("extent", pa.binary()), ("core", pa.binary())])
    names = [c.split()[0] for c in f"{RUN}, {CHUNKS}".split(", ")]
    kinds = [pa.int32(), *[pa.binary()] * 7, pa.int64(), pa.int32(), pa.int32(), pa.binary(), pa.list_(chunk)]

    def emit(bins):
        for part, items in bins.items():
            items.sort(key=lambda x: x[0])
            shared, rest, sizes = front_code(items)
            yield part, np.array(shared, np.int16).tobytes(), np.array(sizes, np.int16).tobytes(), rest, b"".join(x[1] for x in items), np.array([len(x[1]) for x in items], np.int16).tobytes(), np.array([x[2] for x in items], np.int64).tobytes(), np.array([x[3] for x in items], np.int32).tobytes()

    def batch(bins, crowd):
        cols = list(zip(*[(*r, *[None] * 5) for r in emit(bins)], *[(*[None] * 8, *r) for r in crowd]))
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], names=names)

    def run(batches):
        bins, crowd, held = {}, [], 0
        for ids, part, (places,) in _texts(batches, ("places",)):
            for d, raw, where in zip(ids, part, places):
                for w in where or ():
                    p, g = w["pos"], w["g"]
                    if w["crowded"]:
                        crowd.append(chunked(d, raw, p, span, gram))
                        held += 3 * span
                        continue
                    a = max(0, p - (span - gram))
                    item = raw[p : p + span], raw[a:p], d, p
                    bins.setdefault(g % parts, []).append(item)
                    held += len(item[0]) + len(item[1])
                if held > _RUN_BYTES:
                    yield batch(bins, crowd)
                    bins, crowd, held = {}, [], 0
        if bins or crowd:
            yield batch(bins, crowd)

    return run


FEW = 6  # members of a group up to which pairs are compared one by one


def pair_windows(group: list[tuple], shares: list[int], span: int, gram: int) -> list[tuple[int, int, int]]:
    """(member, least o, greatest o): windows starting o bytes before a member's anchor that another member has too.

    A pair's right contexts share the least of the neighbours' prefix lengths between them, its left contexts a suffix; a
    window needs o bytes of the one and span - o of the other.
    """
    out = []
    back = [g[1][::-1] for g in group]
    for i in range(len(group)):
        right = span
        for j in range(i + 1, len(group)):
            right = min(right, shares[j])
            lo = span - right
            if lo > span - gram:
                break
            hi = common(back[i], back[j])
            if lo <= hi:
                out += [(i, lo, hi), (j, lo, hi)]
    return out


def many_windows(group: list[tuple], reach: list[int], span: int, gram: int) -> list[tuple[int, int, int]]:
    """The same for a large group: equal window hashes at each offset, a slice of offsets at a time."""
    width, m = span - gram, len(group)
    left = np.array([len(x[1]) for x in group])
    reach = np.minimum(np.array(reach), [len(x[0]) for x in group])
    raw = np.zeros((m, width + span), np.uint8)
    for i, x in enumerate(group):
        raw[i, width - len(x[1]) : width] = np.frombuffer(x[1], np.uint8)
        raw[i, width : width + len(x[0])] = np.frombuffer(x[0], np.uint8)
    p, inv = _powers(width + span + 1)
    flags = np.zeros((m, width + 2), bool)
    with np.errstate(over="ignore"):
        sums = np.zeros((m, width + span + 1), np.uint64)
        np.cumsum(_table()[:256][raw] * p[:-1], axis=1, out=sums[:, 1:])
        step = max(1, (4 << 20) // m)
        for at in range(0, width + 1, step):
            o = np.arange(at, min(width + 1, at + step))
            v = (sums[:, width - o + span] - sums[:, width - o]) * inv[width - o]
            bad = (left[:, None] < o) | (reach[:, None] < span - o)
            v = np.where(bad, np.arange(m, dtype=np.uint64)[:, None], v)  # differs for each member
            order = np.argsort(v, axis=0, kind="stable")
            v = np.take_along_axis(v, order, axis=0)
            same = v[1:] == v[:-1]
            hit = np.zeros(v.shape, bool)
            hit[1:] |= same
            hit[:-1] |= same
            np.put_along_axis(flags[:, o[0] : o[-1] + 1], order, hit, axis=0)
    flags[:, :-1] &= (left[:, None] >= np.arange(width + 1)) & (reach[:, None] >= span - np.arange(width + 1))
    edge = np.diff(np.concatenate([np.zeros((m, 1), np.int8), flags.astype(np.int8)], axis=1), axis=1)
    who, lo = np.nonzero(edge == 1)
    _, hi = np.nonzero(edge == -1)
    return list(zip(who.tolist(), lo.tolist(), (hi - 1).tolist()))


def _resolve(span: int, gram: int):
    """Reduce side: merge the runs of a part, cut the order into groups, settle the windows of each group."""

    def settle(group, shares, out):
        if len(group) < 2:
            return
        if len(group) <= FEW:
            found = pair_windows(group, shares, span, gram)
        else:
            reach = [max(shares[i] if i else 0, shares[i + 1] if i + 1 < len(group) else 0) for i in range(len(group))]
            found = many_windows(group, reach, span, gram)
        for i, lo, hi in found:
            out.append((group[i][2], group[i][3] - hi, group[i][3] - lo + span))

    def run(batches):
        table = pa.Table.from_batches(list(batches))
        runs, left = [], []
        for r in table.to_pylist():
            shared, sizes = np.frombuffer(r["shared"], np.int16).tolist(), np.frombuffer(r["sizes"], np.int16).tolist()
            cuts = np.concatenate([[0], np.cumsum(np.frombuffer(r["left_sizes"], np.int16).astype(np.int64))]).tolist()
            runs.append((shared, r["rest"], sizes))
            left.append((r["lefts"], cuts, np.frombuffer(r["docs"], np.int64).tolist(), np.frombuffer(r["places"], np.int32).tolist()))
        out, group, shares = [], [], []
        for text, n, run_no, i in merge_runs(runs):
            if n < gram:
                settle(group, shares, out)
                group, shares = [], []
            x, cuts, docs, places = left[run_no]
            group.append((text, x[cuts[i] : cuts[i + 1]], docs[i], places[i]))
            shares.append(n)
        settle(group, shares, out)
        cols = list(zip(*out)) or [(), (), ()]
        yield pa.RecordBatch.from_arrays([pa.array(cols[0], pa.int64()), pa.array(cols[1], pa.int32()), pa.array(cols[2], pa.int32())], names=["doc_id", "a", "b"])

    return run


def _by_part(fn):
    """Apply ``fn`` to each part of a partition that holds whole parts, sorted by part."""

    def run(batches):
        now, held = None, []
        for batch in batches:
            parts = batch.column("part").to_numpy()
            cuts = np.flatnonzero(np.diff(parts)) + 1
            for a, b in zip([0, *cuts], [*cuts, len(parts)]):
                if b == a:
                    continue
                if held and parts[a] != now:
                    yield from fn(held)
                    held = []
                now = parts[a]
                held.append(batch.slice(a, b - a))
        if held:
            yield from fn(held)

    return run


def _window_hashes(span: int):
    """Task side: each context's windows that may repeat, o bytes before the anchor, by two hashes."""

    def run(batches):
        for batch in _slices(batches):
            bodies = batch.column("body").to_pylist()
            lo, hi, at = (batch.column(c).to_numpy().astype(np.int64) for c in ("lo", "hi", "at"))
            many = hi - lo + 1
            row = np.repeat(np.arange(len(bodies)), many)
            o = np.arange(len(row)) - np.repeat(np.cumsum(many) - many, many) + lo[row]
            sizes = np.array([len(x) for x in bodies], np.int64)
            x = (np.cumsum(sizes) - sizes + at)[row] - o
            raw = np.frombuffer(b"".join(bodies), np.uint8)
            _, inv = _powers(len(raw) + 1)
            found = []
            with np.errstate(over="ignore"):
                for half in (0, 1):
                    s = _prefix(raw, half)
                    found.append(_mix((s[x + span] - s[x]) * inv[x]).view(np.int64))
            ids, places = batch.column("doc_id").to_numpy()[row], batch.column("pos").to_numpy()[row]
            yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(places), pa.array(o.astype(np.int32)), pa.array(found[0]), pa.array(found[1])], names=["doc_id", "pos", "o", "h1", "h2"])

    return run


def crowded_spans(contexts: DataFrame, span: int = SPAN) -> DataFrame:
    """Repeated ranges (doc_id, a, b) among contexts of crowded grams (rows of CHUNKS), by counting."""
    chunks = contexts.select("doc_id", "pos", F.inline("chunks"))
    whole = chunks.groupBy("extent").agg(F.count("*").alias("n"), F.min(F.struct("doc_id", "pos", "lo", "hi", "core")).alias("rep")).where("n > 1")
    whole = materialize(whole.select("extent", "rep", F.lit(True).alias("settled")), "extents")
    marked = materialize(chunks.join(whole.select("extent", "settled").hint("merge"), "extent", "left").drop("extent"), "chunks")
    open_ = marked.where("settled is null").drop("settled").unionByName(whole.select("rep.*"))
    cores = materialize(open_.groupBy("core").agg(F.count("*").alias("n")).where("n > 1").select("core"), "cores")
    live = open_.join(cores.hint("merge"), "core", "left_semi").drop("core")
    live = materialize(live.join(contexts.select("doc_id", "pos", "at", "body").hint("merge"), ["doc_id", "pos"]), "live")
    windows = live.mapInArrow(_window_hashes(span), "doc_id long, pos int, o int, h1 long, h2 long")
    # The offset belongs to the key: one window with the gram at two places is not a repeat.
    twice = materialize(windows.groupBy("o", "h1", "h2").agg(F.count("*").alias("n")).where("n > 1").select("o", "h1", "h2"), "windows")
    hit = windows.join(twice.hint("merge"), ["o", "h1", "h2"], "left_semi").select("doc_id", "pos", "o")
    w = Window.partitionBy("doc_id", "pos").orderBy("o")
    runs = hit.withColumn("_run", F.col("o") - F.row_number().over(w)).groupBy("doc_id", "pos", "_run").agg(F.min("o").alias("lo"), F.max("o").alias("hi"))
    ranges = runs.select("doc_id", "pos", "lo", "hi").unionByName(marked.where("settled").select("doc_id", "pos", "lo", "hi"))
    return ranges.select("doc_id", (F.col("pos") - F.col("hi")).alias("a"), (F.col("pos") - F.col("lo") + span).alias("b"))


def repeated_spans(docs: DataFrame, span: int = SPAN, gram: int = GRAM, parts: int | None = None, crowd: int = CROWD) -> DataFrame:
    """Repeated byte ranges (doc_id, a, b), end exclusive, in byte offsets; they may overlap or touch.

    ``docs`` needs doc_id (unique, not null) and text.  A text shorter than ``span`` bytes has none.
    """
    spark = docs.sparkSession
    ship(spark)
    docs = docs.select("doc_id", "text")
    found = docs.mapInArrow(_anchor_rows(span, gram), "g long, k long, doc_id long, pos int")
    # Written first, so that both sides of the join are plain exchanges, of which AQE splits the large partitions.
    twice = materialize(found.groupBy("g").agg(F.count("*").alias("n")).where("n > 1").select("g"), "grams")
    kept = materialize(found.join(twice.hint("merge"), "g", "left_semi"), "anchors")
    contexts = kept.groupBy("g", "k").agg(F.count("*").alias("c"), F.min(F.struct("doc_id", "pos")).alias("rep"))
    contexts = materialize(contexts, "contexts")
    full = kept.join(contexts.where("c > 1").select("g", "k").hint("merge"), ["g", "k"], "left_semi")
    lo, hi = F.greatest(F.lit(0), F.col("pos") - (span - gram)), F.col("pos") + span
    full = full.select("doc_id", lo.cast("int").alias("a"), hi.cast("int").alias("b"))  # b is cut at the text's end when applied
    many = materialize(contexts.groupBy("g").agg(F.count("*").alias("m")).where("m > 1").select("g", (F.col("m") > crowd).alias("crowded")), "groups")
    reps = contexts.join(many.hint("merge"), "g").select("g", "crowded", "rep.*")
    places = reps.groupBy("doc_id").agg(F.collect_list(F.struct("pos", "g", "crowded")).alias("places"))
    parts = parts or max(8, int(spark.conf.get("spark.sql.shuffle.partitions", "200")) * 4)
    runs = docs.join(places.hint("merge"), "doc_id").mapInArrow(_run_rows(parts, span, gram), f"{RUN}, {CHUNKS}")
    if not many.where("crowded").isEmpty():
        runs = materialize(runs, "runs")  # one pass over the texts for both kinds of rows
        full = full.unionByName(crowded_spans(runs.where("part is null").select("doc_id", "pos", "at", "body", "chunks"), span))
    runs = runs.where("part is not null").select(*[c.split()[0] for c in RUN.split(", ")])
    merged = runs.repartition("part").sortWithinPartitions("part").mapInArrow(_by_part(_resolve(span, gram)), "doc_id long, a int, b int")
    return full.unionByName(merged)


def _cut(batches):
    for batch in _slices(batches):
        n_bytes, n_removed, n_spans, digests, kept = [], [], [], [], []
        for text, spans in zip(batch.column("text").to_pylist(), batch.column("spans").to_pylist()):
            raw = (text or "").encode("utf-8", "surrogatepass")
            rest, at, gone, runs = [], 0, 0, 0
            end = -1
            for s in sorted((x["a"], min(x["b"], len(raw))) for x in spans or ()):
                a, b = s
                if a > end:
                    rest.append(raw[max(end, 0) : a])
                    runs += 1
                    gone += b - a
                    end = b
                elif b > end:
                    gone += b - end
                    end = b
            rest.append(raw[max(end, 0) :])
            body = b"".join(rest)
            n_bytes.append(len(raw))
            n_removed.append(gone)
            n_spans.append(runs)
            digests.append(hashlib.sha256(body).hexdigest())
            kept.append(body)
        yield pa.RecordBatch.from_arrays([batch.column("name"), pa.array(n_bytes, pa.int64()), pa.array(n_removed, pa.int64()), pa.array(n_spans, pa.int64()), pa.array(digests, pa.string()), pa.array(kept, pa.binary())], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"])


def suffix_dedup(docs: DataFrame, span: int = SPAN, gram: int = GRAM, crowd: int = CROWD) -> DataFrame:
    """Each document with the bytes of repeated ``span``-byte strings taken out.

    Returns doc_id, n_bytes, n_removed, n_spans (maximal removed runs), kept_sha256 and kept (the remaining bytes;
    cutting may split a code point, so they are binary).  Null text counts as empty; empty and short texts are kept
    whole; an empty table gives an empty result; columns other than doc_id and text are ignored; equal texts of ``span``
    bytes or more remove each other wholly; rows are judged on the input, so no order or tie matters.  Each row is a
    document of its own, whatever its doc_id: a null or repeated doc_id is given on, and its text counts like any other.
    """
    # Numbered and bucketed once: the join that cuts runs and the one that cuts texts both find the texts in place.
    docs = docs.select(F.monotonically_increasing_id().alias("doc_id"), F.col("doc_id").alias("name"), "text")
    docs = materialize_bucketed(docs, "doc_id", "texts")
    spans = repeated_spans(docs, span, gram, crowd=crowd).groupBy("doc_id").agg(F.collect_set(F.struct("a", "b")).alias("spans"))
    both = docs.join(spans.hint("merge"), "doc_id", "left")
    return both.mapInArrow(_cut, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary")
