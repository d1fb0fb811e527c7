"""Jaccard self-join of word n-gram sets by chosen paths.

Each set is embedded as its minwise hashes, one token a coordinate, so that two sets share a coordinate's token with
probability equal to their Jaccard similarity.  A repetition starts from the tokens of two sampled coordinates: sets
that share both meet in a bucket.  A bucket that is large and whose members are dissimilar is split again on further
sampled coordinates, recursively; small or dense buckets are settled by brute force on the whole sets.  A repetition
draws the coordinates of its splits itself.  Repetitions are added until a pair at the threshold is missed with
probability 1 - recall at most, were all its buckets split to the end.

Copies (equal n-gram sets) are one node.  Buckets with the same members are settled once.  A large dense bucket is cut into
blocks of so many sets and so many bytes at most, and pairs of blocks are settled in tasks of bounded memory, a slice of
either block at a time; such a task returns a count for each set and a forest of its links, never pairs.  A set is copied
once for each block of its bucket.  A pair that meets in several buckets counts in the least of them.
"""

from __future__ import annotations

import hashlib
import math
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tempagg.runtime import materialize, ship

WORD = re.compile(r"\w+")
N, THRESHOLD, RECALL = 5, 0.8, 0.9995
COORDINATES, SMALL, BRANCH, MAX_SPLITS = 64, 256, 3, 4
#: Sets and bytes of grams of a block at most, and sets of a slice that one product compares.
BLOCK, BLOCK_BYTES, SLICE = 4096, 48 << 20, 512
DENSE = 1 / BRANCH  # a split keeps about BRANCH * (mean similarity) of a bucket's pairs: from here on it saves nothing
_STEP = np.uint64(0x9E3779B97F4A7C15)


class _Words(dict):
    def __missing__(self, w):
        h = int.from_bytes(hashlib.blake2b(w.encode("utf-8", "surrogatepass"), digest_size=8).digest(), "little")
        if len(self) < 500_000:
            self[w] = h
        return h


def _mix(x: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return x ^ (x >> np.uint64(31))


def shingles(text: str | None, n: int = N, words: dict | None = None) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the runs of n words (letters and digits, in lower case).

    A text of fewer than n words, but one at least, has a single shingle: all its words.  Without words: none.
    """
    words = _Words() if words is None else words
    found = WORD.findall((text or "").lower())
    if not found:
        return np.zeros(0, np.uint64)
    h = np.fromiter(map(words.__getitem__, found), np.uint64, len(found))
    n = min(n, len(h))
    with np.errstate(over="ignore"):
        out = np.zeros(len(h) - n + 1, np.uint64)
        for j in range(n):
            out = (out + h[j : j + len(out)]) * _STEP
    return np.unique(_mix(out + np.uint64(n)))


def signature(s: np.ndarray, coordinates: int = COORDINATES) -> np.ndarray:
    """Minwise hashes of a set, 32 bits each."""
    keys = _mix(np.arange(1, coordinates + 1, dtype=np.uint64))
    out = np.full(coordinates, 0xFFFFFFFF, np.uint32)
    for at in range(0, len(s), 4096):
        part = s[at : at + 4096, None]
        with np.errstate(over="ignore"):
            x = (part ^ (part >> np.uint64(29)) ^ keys) * _STEP
            x ^= x >> np.uint64(32)
            x *= np.uint64(0xD6E8FEB86659FD93)
        out = np.minimum(out, (x >> np.uint64(32)).astype(np.uint32).min(axis=0))
    return out


def _sketches(n: int):
    def run(batches):
        words = _Words()
        for b in batches:
            ids = b.column("doc_id").to_pylist()
            text = b.column("text")
            for at in range(0, len(ids), 512):
                keys, sizes, sigs = [], [], []
                for t in text[at : at + 512].to_pylist():
                    s = shingles(t, n, words)
                    keys.append(hashlib.blake2b(s.tobytes(), digest_size=16).digest() if len(s) else None)
                    sizes.append(len(s))
                    sigs.append(signature(s).view(np.int32).tolist() if len(s) else None)
                yield pa.RecordBatch.from_arrays([pa.array(ids[at : at + 512], pa.int64()), pa.array(keys, pa.binary()), pa.array(sizes, pa.int32()), pa.array(sigs, pa.list_(pa.int32()))], names=["doc_id", "key", "n", "sig"])

    return run


def _sets(n: int):
    def run(batches):
        words = _Words()
        for b in batches:
            text = b.column("text")
            for at in range(0, len(b), 256):
                part = b.slice(at, 256)
                s = [shingles(t, n, words).tobytes() for t in text[at : at + 256].to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("leaves"), pa.array(s, pa.binary())], names=["doc_id", "leaves", "grams"])

    return run


def overlaps(a: list[np.ndarray], b: list[np.ndarray]) -> np.ndarray:
    """Sizes of all intersections of sets in a with sets in b, as products of 0/1 matrices, a tile of columns at a time."""
    ta, tb = np.concatenate(a), np.concatenate(b)
    common = np.intersect1d(ta, tb)
    ra, rb = np.repeat(np.arange(len(a)), [len(x) for x in a]), np.repeat(np.arange(len(b)), [len(x) for x in b])
    ca, cb = np.searchsorted(common, ta), np.searchsorted(common, tb)
    ok = lambda c, t: (c < len(common)) & (common[np.minimum(c, len(common) - 1)] == t) if len(common) else np.zeros(len(t), bool)
    ka, kb = ok(ca, ta), ok(cb, tb)
    ra, ca, rb, cb = ra[ka], ca[ka], rb[kb], cb[kb]
    oa, ob = np.argsort(ca, kind="stable"), np.argsort(cb, kind="stable")
    ra, ca, rb, cb = ra[oa], ca[oa], rb[ob], cb[ob]
    out = np.zeros((len(a), len(b)), np.float32)
    width = 4096
    for at in range(0, len(common), width):
        x, y = slice(*np.searchsorted(ca, [at, at + width])), slice(*np.searchsorted(cb, [at, at + width]))
        w = min(width, len(common) - at)
        ma, mb = np.zeros((len(a), w), np.float32), np.zeros((len(b), w), np.float32)
        ma[ra[x], ca[x] - at] = 1
        mb[rb[y], cb[y] - at] = 1
        out += ma @ mb.T
    return out


def similar(a: list[np.ndarray], b: list[np.ndarray], threshold: float) -> np.ndarray:
    """Which sets of a and b have at least the given Jaccard similarity, exactly."""
    x = overlaps(a, b)
    sizes = np.array([len(s) for s in a], np.float64)[:, None] + np.array([len(s) for s in b], np.float64)[None, :]
    return x >= threshold * (sizes - x) - 1e-9


class Forest:
    """Least id of each node's component, links added a rectangle at a time."""

    def __init__(self, n: int):
        self.up = list(range(n))

    def top(self, i: int) -> int:
        up = self.up
        while up[i] != i:
            up[i] = up[up[i]]
            i = up[i]
        return i

    def join(self, a: np.ndarray, b: np.ndarray, hit: np.ndarray) -> None:
        """Nodes a[i] and b[j] are linked where hit[i, j]; nodes are in the order of their ids."""
        for i in np.flatnonzero(hit.any(axis=1)):
            x = self.top(int(a[i]))
            for y in {self.top(j) for j in b[hit[i]].tolist()}:
                if x != y:
                    x, y = min(x, y), max(x, y)
                    self.up[y] = x


def _settle(threshold: float, width: int = SLICE):
    def run(key, table):
        leaf, x, y = key[0].as_py(), key[1].as_py(), key[2].as_py()
        ids, first = np.unique(table.column("doc_id").to_numpy(), return_index=True)
        table = table.take(pa.array(first))
        block = table.column("block").to_numpy()
        sets = [np.frombuffer(s, np.uint64) for s in table.column("grams").to_pylist()]
        leaves = [[v for v in r if v < leaf] for r in table.column("leaves").to_pylist()]
        a, b = np.flatnonzero(block == x), np.flatnonzero(block == y)
        forest, links, linked = Forest(len(ids)), np.zeros(len(ids), np.int64), np.zeros(len(ids), bool)
        for i in range(0, len(a), width):
            for j in range(i if x == y else 0, len(b), width):
                p, q = a[i : i + width], b[j : j + width]
                hit = similar([sets[k] for k in p], [sets[k] for k in q], threshold)
                if x == y and i == j:
                    np.fill_diagonal(hit, False)
                if not hit.any():
                    continue
                forest.join(p, q, hit)
                linked[p] |= hit.any(axis=1)
                linked[q] |= hit.any(axis=0)
                earlier = sorted({v for k in p for v in leaves[k]} & {v for k in q for v in leaves[k]})
                if earlier:  # a pair that shares an earlier bucket is counted there
                    at = {v: n for n, v in enumerate(earlier)}
                    mp, mq = np.zeros((len(p), len(earlier)), np.float32), np.zeros((len(q), len(earlier)), np.float32)
                    for m, part in ((mp, p), (mq, q)):
                        for n, k in enumerate(part):
                            m[n, [at[v] for v in leaves[k] if v in at]] = 1
                    hit = hit & ~((mp @ mq.T) > 0)
                links[p] += hit.sum(axis=1)
                if not (x == y and i == j):
                    links[q] += hit.sum(axis=0)
        some = np.flatnonzero(linked)
        low = ids[[forest.top(int(k)) for k in some]] if len(some) else ids[:0]
        return pa.table({"doc_id": pa.array(ids[some], pa.int64()), "to": pa.array(low, pa.int64()), "links": pa.array(links[some], pa.int64())})

    return run


def repetitions(threshold: float = THRESHOLD, recall: float = RECALL) -> int:
    """Starts needed so that a pair at the threshold shares a two-token start with probability ``recall``, if none is split."""
    return max(1, math.ceil(math.log(1 - recall) / math.log(1 - threshold**2)))


def _mask(coordinates: list[int]) -> np.uint64:
    return np.uint64(sum(1 << c for c in coordinates))


def plan(threshold: float = THRESHOLD, recall: float = RECALL, trials: int = 400_000) -> list[tuple[list[int], list[list[int]]]]:
    """Each start's two coordinates and the BRANCH coordinates of each of its MAX_SPLITS splits.

    A start draws its coordinates without repeats and on its own, so that what one loses in its splits another can find.
    Starts are added until, of simulated pairs at the threshold, ``recall`` come through when every bucket is split to
    the end; the simulation goes through these very draws, so coordinates that starts share are reckoned with.
    """
    rng = np.random.default_rng(3)
    pairs = np.zeros(trials, np.uint64)  # bit c: the pair agrees on coordinate c
    for c in range(COORDINATES):
        pairs |= (rng.random(trials) < threshold).astype(np.uint64) << np.uint64(c)
    out, fresh = [], []
    for _ in range(COORDINATES * (COORDINATES - 1) // 2):
        fresh = fresh if len(fresh) > 1 else rng.permutation(COORDINATES).tolist()  # starts share no coordinate while there are enough
        start, fresh = fresh[:2], fresh[2:]
        rest = rng.permutation([c for c in range(COORDINATES) if c not in start]).tolist()
        splits = [rest[d * BRANCH : (d + 1) * BRANCH] for d in range(MAX_SPLITS)]
        out.append((start, splits))
        both = _mask(start)
        found = (pairs & both) == both
        for s in splits:
            found &= (pairs & _mask(s)) != 0
        pairs = pairs[~found]
        if len(pairs) <= (1 - recall) * trials:
            break
    return out


def leaves(nodes: DataFrame, threshold: float, recall: float, small: int = SMALL) -> DataFrame:
    """(leaf, doc_id) of the buckets of two or more members in which the paths of (doc_id, sig) end."""
    drawn = plan(threshold, recall)
    rng = np.random.default_rng(4)
    at = F.array(*[F.struct(F.lit(r).alias("start"), F.xxhash64(F.lit(r), F.col("sig")[i], F.col("sig")[j]).alias("leaf")) for r, ((i, j), _) in enumerate(drawn)])
    path = nodes.select("doc_id", "sig", F.explode(at).alias("at")).select("doc_id", "sig", "at.start", "at.leaf")
    done = None
    for depth in range(MAX_SPLITS + 1):
        size = path.groupBy("leaf").agg(F.count("*").alias("m")).where("m > 1")
        path = path.join(size.hint("merge"), "leaf")
        if depth == MAX_SPLITS:
            part = path.select("leaf", "doc_id")
            return part if done is None else done.unionByName(part)
        path = materialize(path, "paths")
        probes = rng.choice(COORDINATES, 4, replace=False).tolist()
        large = path.where(F.col("m") > small)
        seen = large.select("leaf", "m", F.posexplode(F.array(*[F.col("sig")[i] for i in probes])).alias("c", "v")).groupBy("leaf", "m", "c", "v").agg(F.count("*").alias("k"))
        mixed = seen.groupBy("leaf", "m").agg((F.sum(F.col("k") * (F.col("k") - 1)) / (len(probes) * F.col("m") * (F.col("m") - 1))).alias("near")).where(F.col("near") < DENSE).select("leaf")
        mixed = materialize(mixed, "mixed")
        part = path.join(mixed.hint("merge"), "leaf", "left_anti").select("leaf", "doc_id")
        done = part if done is None else done.unionByName(part)
        if mixed.isEmpty():
            return done
        picks = F.array(*[F.array(*[F.lit(i) for i in splits[depth]]) for _, splits in drawn])[F.col("start")]
        deeper = F.transform(picks, lambda i: F.xxhash64(F.lit(depth), F.col("leaf"), i, F.get(F.col("sig"), i)))
        path = path.join(mixed.hint("merge"), "leaf", "left_semi").select("doc_id", "sig", "start", F.explode(deeper).alias("leaf"))
    return done


def connected(edges: DataFrame) -> DataFrame:
    """(node, class): each node's least node reachable over edges (doc_id, to); labels spread and jump until none changes."""
    both = edges.where("doc_id != to").select(F.col("doc_id").alias("u"), F.col("to").alias("v"))
    both = materialize(both.unionByName(both.select(F.col("v").alias("u"), F.col("u").alias("v"))).distinct(), "edges")
    label = materialize(both.groupBy("u").agg(F.least(F.col("u"), F.min("v")).alias("c")), "labels")
    while True:
        around = both.join(label.select(F.col("u").alias("v"), "c").hint("merge"), "v").groupBy("u").agg(F.min("c").alias("d"))
        spread = label.join(around.hint("merge"), "u").select("u", F.col("c").alias("old"), F.least("c", "d").alias("c"))
        jump = spread.join(label.select(F.col("u").alias("c"), F.col("c").alias("e")).hint("merge"), "c", "left").select("u", "old", F.least("c", F.coalesce("e", "c")).alias("c"))
        new = materialize(jump, "labels")
        if new.where("old != c").isEmpty():
            return new.select(F.col("u").alias("node"), F.col("c").alias("class"))
        label = new.select("u", "c")


def ngram_join(docs: DataFrame, n: int = N, threshold: float = THRESHOLD, recall: float = RECALL, small: int = SMALL, block: int = BLOCK, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """doc_id, class_id, n_links, n_copies of every row: near-duplicate classes of whole texts.

    Two documents are linked if the Jaccard similarity of their sets of word n-grams is at least ``threshold``, judged
    exactly; pairs are found with the given ``recall`` at the threshold, and surer above it.  ``class_id`` is the least doc_id of
    the connected class, ``n_links`` the number of *other n-gram sets* that the row's is linked with, ``n_copies`` the
    documents that have its set.  Null, empty or wordless texts have no n-grams and stand alone.  Fewer than n words make
    one n-gram.  doc_id names a document; rows repeated under one id share a class, and rows of null doc_id stand alone, with a
    null class_id.  An empty table gives an empty result; other columns are ignored.
    """
    ship(docs.sparkSession)
    unnamed = docs.where("doc_id is null").select(F.lit(None).cast("long").alias("doc_id"), F.lit(None).cast("long").alias("class_id"), F.lit(0).cast("long").alias("n_links"), F.lit(1).cast("long").alias("n_copies"))
    docs = docs.select("doc_id", "text").where("doc_id is not null")
    sketch = materialize(docs.mapInArrow(_sketches(n), "doc_id long, key binary, n int, sig array<int>"), "sketches")
    reps = sketch.where("key is not null").groupBy("key").agg(F.min(F.struct("doc_id", "sig", "n")).alias("r"), F.countDistinct("doc_id").alias("n_copies"))
    reps = materialize(reps.select("key", "r.doc_id", "r.sig", "r.n", "n_copies"), "sets")
    member = leaves(reps.select("doc_id", "sig"), threshold, recall, small)
    print_ = member.groupBy("leaf").agg(F.count("*").alias("m"), F.bit_xor(F.xxhash64("doc_id")).alias("p"), F.bit_xor(F.xxhash64(F.lit(1), "doc_id")).alias("q"))
    once = print_.groupBy("m", "p", "q").agg(F.min("leaf").alias("leaf")).select("leaf", "m")
    member = materialize(member.join(once.hint("merge"), "leaf"), "members")
    heavy = member.join(reps.select("doc_id", "n").hint("merge"), "doc_id").groupBy("leaf").agg(F.sum(F.col("n").cast("long") * 8).alias("bytes")).where(F.col("bytes") > block_bytes)
    member = member.join(heavy, "leaf", "left")
    blocks = F.greatest(F.ceil(F.col("m") / block), F.ceil(F.coalesce("bytes", F.lit(0)) / block_bytes)).cast("int")
    sizes = member.select("leaf", "doc_id", blocks.alias("nb"))
    lists = member.groupBy("doc_id").agg(F.sort_array(F.collect_set("leaf")).alias("leaves"))
    grams = docs.join(lists.hint("merge"), "doc_id").mapInArrow(_sets(n), "doc_id long, leaves array<long>, grams binary")
    rows = sizes.join(grams.hint("merge"), "doc_id").withColumn("block", F.pmod(F.xxhash64("doc_id"), F.col("nb")).cast("int"))
    others = F.transform(F.sequence(F.lit(0), F.col("nb") - 1), lambda j: F.struct(F.least("block", j).alias("x"), F.greatest("block", j).alias("y")))
    tiles = rows.select("leaf", F.explode(others).alias("t"), "block", "doc_id", "leaves", "grams").select("leaf", "t.x", "t.y", "block", "doc_id", "leaves", "grams")
    found = materialize(tiles.groupBy("leaf", "x", "y").applyInArrow(_settle(threshold), "doc_id long, to long, links long"), "links")
    links = found.groupBy("doc_id").agg(F.sum("links").alias("n_links"))
    classes = connected(found.select("doc_id", "to"))
    known = reps.select("key", "doc_id", "n_copies").join(links.hint("merge"), "doc_id", "left").join(classes.withColumnRenamed("node", "doc_id").hint("merge"), "doc_id", "left")
    known = known.select("key", F.coalesce("class", "doc_id").alias("class_id"), F.coalesce("n_links", F.lit(0)).alias("n_links"), "n_copies")
    out = sketch.select("doc_id", "key").join(known.hint("merge"), "key", "left")
    out = out.select("doc_id", F.coalesce("class_id", "doc_id").alias("class_id"), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("n_copies", F.lit(1)).cast("long").alias("n_copies"))
    return out.unionByName(unnamed)
