"""Approximate nearest neighbours by randomly rotated one-bit codes.

A vector, less its list's centroid, is rotated at random and kept as one sign bit a dimension, with two scalars: its
length, and the inner product of its direction with its code's.  From the bits and these scalars follows an unbiased
estimate of a query's inner product with the vector, and a bound that holds the error with high probability.  In a tile the
vectors of best estimate are measured first; of the others only those are reranked whose lower bound on the distance does not
exceed the k-th exact distance found so.

Lists, rotation and the number of lists a query probes are fitted on a bounded sample; every row is indexed, and the lists
grow in number with the rows.  Lists of many rows are cut into cells by hash of the id, and so are the queries of a list, so
no task holds an unbounded group.  Of rows with equal vectors in a cell only the k + 1 of least id can be among the nearest.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tempagg.llm.topk import finite, grid, matrix, nearness, tree_merge
from tempagg.runtime import materialize, ship

#: Vectors to fit on at least and at most; lists at most and sampled vectors for each; rows of a cell, queries of a cell.
SAMPLE, MAX_SAMPLE, MAX_LISTS, PER_LIST, CELL, QUERY_CELL = 20_000, 320_000, 8192, 40, 16_384, 1024
RECALL, EPSILON = 0.98, 2.5
_ROWS = 4096  # rows of a slice of a distance matrix


def rotation(dim: int, seed: int = 11) -> np.ndarray:
    return np.linalg.qr(np.random.default_rng(seed).standard_normal((dim, dim)))[0]


def kmeans(x: np.ndarray, k: int, rounds: int = 8, seed: int = 5) -> np.ndarray:
    rng = np.random.default_rng(seed)
    c = x[rng.choice(len(x), k, replace=False)].copy()
    for _ in range(rounds):
        near = nearest_list(x, c)
        n = np.bincount(near, minlength=k)
        total = np.stack([np.bincount(near, x[:, d], minlength=k) for d in range(x.shape[1])], 1)
        c = np.where(n[:, None] > 0, total / np.maximum(n, 1)[:, None], c)
    return c


def squared(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.maximum(0, (a * a).sum(1)[:, None] + (b * b).sum(1)[None, :] - 2 * a @ b.T)


def nearest_list(x: np.ndarray, c: np.ndarray) -> np.ndarray:
    """The nearest centroid of each row, a slice of rows at a time."""
    return np.concatenate([squared(x[at : at + _ROWS], c).argmin(1) for at in range(0, len(x), _ROWS)]) if len(x) else np.zeros(0, int)


def lists_for(rows: int) -> int:
    """Lists grow as the square root of the rows, so that a probe reads a shrinking share of them."""
    return int(max(1, min(MAX_LISTS, np.sqrt(rows) / 4)))


class Index:
    """What is fitted: centroids, rotation, lists probed at least.  Bounded by MAX_LISTS and the dimension."""

    def __init__(self, sample: np.ndarray, rows: int, k: int, recall: float = RECALL):
        self.dim = sample.shape[1]
        self.lists = max(1, min(lists_for(rows), len(sample) // PER_LIST))
        self.centroids = kmeans(sample, self.lists)
        self.turn = rotation(self.dim)
        self.probes = self._probes(sample, k, recall)

    def _probes(self, x: np.ndarray, k: int, recall: float) -> int:
        """Fewest lists that hold the share ``recall`` of the sample's own neighbours, and two to spare."""
        asked = x[:: max(1, len(x) // 300)][:300]
        d = squared(asked, x)
        near = np.argpartition(d, min(k, len(x) - 1), axis=1)[:, : k + 1]
        home = nearest_list(x, self.centroids)
        place = np.argsort(np.argsort(squared(asked, self.centroids), axis=1), axis=1)
        need = np.take_along_axis(place, home[near], axis=1)
        return int(min(self.lists, np.ceil(np.quantile(need, recall)) + 3))

    def encode(self, x: np.ndarray, home: np.ndarray):
        """(packed bits, lengths, inner products with the codes' directions)."""
        r = (x - self.centroids[home]) @ self.turn.T
        length = np.sqrt((r * r).sum(1))
        bits = r > 0
        fit = np.abs(r).sum(1) / np.sqrt(self.dim) / np.maximum(length, 1e-300)
        return np.packbits(bits, axis=1), length, np.where(length > 0, fit, 1.0)

    def estimate(self, q: np.ndarray, at: int, bits: np.ndarray, length: np.ndarray, fit: np.ndarray):
        """(estimated squared distances, bounds on their errors) of queries to the rows of list ``at``."""
        r = (q - self.centroids[at]) @ self.turn.T
        size = np.sqrt((r * r).sum(1))
        signs = (np.unpackbits(bits, axis=1)[:, : self.dim].astype(np.float32) * 2 - 1) / np.sqrt(self.dim)
        inner = (r @ signs.T) / fit
        spread = np.sqrt(np.maximum(0, 1 - fit * fit) / max(1, self.dim - 1)) / fit
        d = size[:, None] ** 2 + length[None, :] ** 2 - 2 * length[None, :] * inner
        return d, 2 * EPSILON * size[:, None] * (length * spread)[None, :] + 1e-9


def nearest(vectors: DataFrame, queries: Column, k: int = 10, sample: int = SAMPLE, recall: float = RECALL) -> DataFrame:
    """query_id, rank, vec_id, score: for each query row the k nearest rows found, score the Euclidean distance.

    ``queries``: a condition on the rows of ``vectors`` that picks the queries; all rows but those of the query's own id
    are candidates; ties go to the smaller vec_id; all candidates are returned if fewer than k exist.  Distances are
    exact, on the original vectors in double precision.  Rows with a null vec_id and vectors that are null, empty, zero,
    or hold null or non-finite components take no part.  The index is of the vectors of the sample's commonest length; those of
    other lengths are searched exactly, each among its own.  A vec_id of several rows counts once, at its nearest.  An empty
    table gives an empty result; other columns are ignored.  At most ``sample`` rows, or PER_LIST a list if that is more
    (MAX_SAMPLE at most), those of least hash, are used to fit; ``recall`` is aimed at in choosing how many lists to probe.
    """
    spark = vectors.sparkSession
    ship(spark)
    dots = F.exists(F.col("embedding"), lambda c: c != 0)
    rows = vectors.select("vec_id", F.col("embedding").cast("array<double>").alias("embedding"), F.coalesce(queries, F.lit(False)).alias("is_query")).where(F.col("vec_id").isNotNull() & finite(F.col("embedding")) & dots)
    total = rows.count()
    if not total:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    many = min(MAX_SAMPLE, max(sample, PER_LIST * lists_for(total)))
    taken = rows.orderBy(F.xxhash64("vec_id"), "vec_id").limit(many).select("embedding").toArrow().column(0).combine_chunks()
    taken = pa.concat_arrays(taken.chunks) if isinstance(taken, pa.ChunkedArray) else taken
    sizes = taken.value_lengths().to_numpy(zero_copy_only=False)
    dim = int(np.bincount(sizes).argmax())
    index = Index(matrix(taken.filter(pa.array(sizes == dim))), total, k, recall)
    shared = spark.sparkContext.broadcast(index)

    def encode(batches):
        ix = shared.value
        for b in (b.slice(at, _ROWS) for b in batches for at in range(0, len(b), _ROWS)):
            v = matrix(b.column("embedding"))
            home = nearest_list(v, ix.centroids)
            bits, length, fit = ix.encode(v, home)
            yield pa.RecordBatch.from_arrays([b.column("vec_id"), b.column("is_query"), b.column("embedding"), b.column("same"), pa.array(home.astype(np.int32)), pa.array([r.tobytes() for r in bits], pa.binary()), pa.array(length), pa.array(fit)], names=["vec_id", "is_query", "embedding", "same", "list", "bits", "length", "fit"])

    coded = rows.where(F.size("embedding") == dim).withColumn("same", F.xxhash64("embedding")).mapInArrow(encode, "vec_id long, is_query boolean, embedding array<double>, same long, list int, bits binary, length double, fit double")
    coded = materialize(coded, "codes")
    held = {r.list: r.n for r in coded.groupBy("list").agg(F.count("*").alias("n")).collect()}  # MAX_LISTS rows at most
    sizes = np.array([held.get(i, 0) for i in range(index.lists)])

    def probe(batches):
        ix = shared.value
        for b in (b.slice(at, 512) for b in batches for at in range(0, len(b), 512)):
            q, v = b.column("query_id").to_pylist(), matrix(b.column("qv"))
            out = []
            for i, row in enumerate(np.argsort(squared(v, ix.centroids), axis=1, kind="stable")):
                enough = int(np.searchsorted(np.cumsum(sizes[row]), 4 * k + 1)) + 1
                out += [(i, int(c)) for c in row[: max(ix.probes, enough)] if sizes[c]]
            at = [i for i, _ in out]
            yield pa.RecordBatch.from_arrays([pa.array([q[i] for i in at], pa.int64()), b.column("qv").take(pa.array(at, pa.int32())), pa.array([c for _, c in out], pa.int32())], names=["query_id", "qv", "list"])

    own = coded.where("is_query").select(F.col("vec_id").alias("query_id"), F.col("embedding").alias("qv"))
    asked = materialize(own.mapInArrow(probe, "query_id long, qv array<double>, list int"), "probes")
    wanted = {r.list: r.n for r in asked.groupBy("list").agg(F.count("*").alias("n")).collect()}
    plan = spark.createDataFrame([(i, max(1, -(-int(sizes[i]) // CELL)), max(1, -(-wanted.get(i, 0) // QUERY_CELL))) for i in range(index.lists)], "list int, nc int, nq int")
    cells = lambda a, n: F.pmod(F.xxhash64(a), F.col(n)).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    cand = coded.join(F.broadcast(plan), "list").select("list", cells("vec_id", "nc").alias("cb"), every("nq").alias("qb"), "vec_id", "same", "embedding", "bits", "length", "fit")
    ask = asked.join(F.broadcast(plan), "list").select("list", every("nc").alias("cb"), cells("query_id", "nq").alias("qb"), "query_id", "qv")

    def tile(key, left, right):
        ix, out = shared.value, ([], [], [])
        if len(left) and len(right):
            ids, same = right.column("vec_id").to_numpy(), right.column("same").to_numpy()
            order = np.lexsort((ids, same))  # of equal vectors the least ids
            group = np.concatenate([[0], np.cumsum(np.diff(same[order]) != 0)])
            place = np.arange(len(order)) - np.searchsorted(group, group)
            keep = np.sort(order[place <= k])
            ids, v = ids[keep], matrix(right.column("embedding"))[keep]
            bits = np.frombuffer(b"".join(right.column("bits").to_pylist()), np.uint8).reshape(len(right), -1)[keep]
            length, fit = right.column("length").to_numpy()[keep], right.column("fit").to_numpy()[keep]
            for at in range(0, len(left), 256):
                part = left.slice(at, 256)
                asked_for = matrix(part.column("qv"))
                d, err = ix.estimate(asked_for, key[0].as_py(), bits, length, fit)
                for me, q, about, off in zip(part.column("query_id").to_pylist(), asked_for, d, err):
                    other = np.flatnonzero(ids != me)
                    first = other[np.argpartition(about[other], 2 * k)[: 2 * k]] if len(other) > 2 * k else other
                    near = np.sqrt(((v[first] - q) ** 2).sum(1))
                    sure = np.full(len(ids), np.inf)
                    sure[first] = near
                    if len(other) > len(first):
                        names = np.unique(ids[first], return_index=True)[1]  # a repeated id is one neighbour
                        bound = np.partition(near[names], k - 1)[k - 1] if len(names) >= k else np.inf
                        more = other[(about - off)[other] <= bound * bound]
                        more = more[np.isinf(sure[more])]
                        sure[more] = np.sqrt(((v[more] - q) ** 2).sum(1))
                    best = np.lexsort((ids, sure))
                    best = best[sure[best] < np.inf]
                    best = best[np.sort(np.unique(ids[best], return_index=True)[1])][:k]
                    out[0].append(np.full(len(best), me, np.int64))
                    out[1].append(ids[best])
                    out[2].append(sure[best])
        cols = [np.concatenate(c) if c else np.zeros(0, t) for c, t in zip(out, (np.int64, np.int64, float))]
        return pa.table({"query_id": cols[0], "tile": np.full(len(cols[0]), key[0].as_py(), np.int64), "vec_id": cols[1], "score": cols[2]})

    keys = ["list", "cb", "qb"]
    parts = ask.groupBy(*keys).cogroup(cand.groupBy(*keys)).applyInArrow(tile, "query_id long, tile long, vec_id long, score double")
    parts = parts.groupBy("query_id", "vec_id").agg(F.min("tile").alias("tile"), F.min("score").alias("score"))
    out = tree_merge(parts, k, index.lists, [F.col("score"), F.col("vec_id")])
    if (sizes_other := total - int(sum(sizes))) > 0:
        rest = rows.where(F.size("embedding") != dim).select(F.size("embedding").alias("dim"), "vec_id", "is_query", F.col("embedding").alias("v"))
        exact = grid(rest, k, nearness, "double").withColumn("score", -F.col("score"))
        out = out.unionByName(exact) if sizes_other < total else exact
    return out
