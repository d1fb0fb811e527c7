"""Exact top-k search: tiled matrix products of query blocks and shards, and tree merging of the top lists.

Queries and rows are dealt by the hash of their id into a grid of blocks and shards, so a vector that a third of all rows
share makes no hot tile.  A side of a tile takes as many vectors as its bytes allow, so a vector is copied once for each block
of the other side, not for each thousand rows.  A tile is one task of bounded memory: it multiplies a slice of its queries at a
time, keeps k rows per query, and the lists merge in a tree of bounded fan-in.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tempagg.runtime import ship

#: Bytes of one side of a tile, bytes of a slice of scores, rows below which a shard is not worth a task, lists merged at once.
TILE_BYTES, SLICE_BYTES, LEAST_ROWS, FAN = 32 << 20, 32 << 20, 512, 32


def finite(v: Column) -> Column:
    """Not null, and every component a finite number."""
    x = v.cast("array<double>")
    return v.isNotNull() & F.coalesce(F.forall(x, lambda c: c.isNotNull() & ~F.isnan(c) & (F.abs(c) < float("inf"))), F.lit(False))


def matrix(column: pa.ChunkedArray | pa.Array) -> np.ndarray:
    """Equal-length lists as a matrix."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if isinstance(column, pa.ChunkedArray):
        column = pa.concat_arrays(column.chunks)
    n = len(column)
    flat = column.flatten().to_numpy(zero_copy_only=False)
    return flat.reshape(n, len(flat) // n) if n else np.zeros((0, 0))


def best(score: np.ndarray, ids: np.ndarray, k: int) -> np.ndarray:
    """Places of the k greatest scores, best first, ties to the smaller id."""
    if len(score) > k:
        kth = np.partition(score, len(score) - k)[len(score) - k]
        at = np.flatnonzero(score >= kth)
    else:
        at = np.arange(len(score))
    return at[np.lexsort((ids[at], -score[at]))][:k]


def tree_merge(parts: DataFrame, k: int, tiles: int, order: list[Column], fan: int = FAN) -> DataFrame:
    """Merge the tiles' lists (query_id, tile, vec_id, score) into the k first of each query, with their rank."""
    while tiles > fan:
        tiles = -(-tiles // fan)
        w = Window.partitionBy("query_id", "tile").orderBy(*order)
        parts = parts.withColumn("tile", (F.col("tile") / fan).cast("long")).withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).drop("rank")
    w = Window.partitionBy("query_id").orderBy(*order)
    return parts.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def integer_product(q: np.ndarray, c: np.ndarray) -> np.ndarray:
    """q times c transposed, exactly: in doubles while every sum stays below 2**53, else in 64-bit integers."""
    bound = np.abs(q).max(initial=0).astype(float) * np.abs(c).max(initial=0).astype(float) * max(1, q.shape[1])
    if bound < 2**53:
        return (q.astype(np.float64) @ c.astype(np.float64).T).astype(np.int64)
    return q.astype(np.int64) @ c.astype(np.int64).T


def nearness(q: np.ndarray, c: np.ndarray) -> np.ndarray:
    """Euclidean distances with their sign turned, each from the differences themselves."""
    return np.stack([-np.sqrt(((c - x) ** 2).sum(1)) for x in q]) if len(q) else np.zeros((0, len(c)))


def grid(rows: DataFrame, k: int, product, score: str, tile_bytes: int = TILE_BYTES) -> DataFrame:
    """query_id, rank, vec_id, score: the k rows of greatest ``product`` with each query, of rows (dim, vec_id, is_query, v)."""
    spark = rows.sparkSession
    n = rows.agg(F.count("*").alias("n"), F.count_if("is_query").alias("q"), F.max("dim").alias("dim")).first()
    side = max(1, tile_bytes // (8 * max(1, n.dim or 1)))
    nq = max(1, -(-n.q // side))
    wanted = -(-2 * spark.sparkContext.defaultParallelism // nq)
    nc = max(1, -(-n.n // side), min(wanted, -(-n.n // LEAST_ROWS)))
    block = lambda c, m: F.pmod(F.xxhash64(c), F.lit(m)).cast("int")
    every = lambda m: F.explode(F.sequence(F.lit(0), F.lit(m - 1)))
    cand = rows.select("dim", "vec_id", "v", block("vec_id", nc).alias("cb"), every(nq).alias("qb"))
    ask = rows.where("is_query").select("dim", F.col("vec_id").alias("query_id"), F.col("v").alias("qv"), block("vec_id", nq).alias("qb"), every(nc).alias("cb"))

    def tile(key, left, right):
        out = [], [], []
        if len(left) and len(right):
            own, first = np.unique(left.column("query_id").to_numpy(), return_index=True)
            ids, once = np.unique(right.column("vec_id").to_numpy(), return_index=True)
            q, c = matrix(left.column("qv"))[first], matrix(right.column("v"))[once]
            step = max(1, SLICE_BYTES // (8 * len(ids)))
            for at in range(0, len(own), step):
                for s, me in zip(product(q[at : at + step], c), own[at : at + step]):
                    i = int(np.searchsorted(ids, me))
                    if i < len(ids) and ids[i] == me:
                        s, names = np.delete(s, i), np.delete(ids, i)
                    else:
                        names = ids
                    top = best(s, names, k)
                    out[0].append(np.full(len(top), me))
                    out[1].append(names[top])
                    out[2].append(s[top])
        kinds = np.int64, np.int64, np.int64 if score == "long" else float
        cols = [np.concatenate(x) if x else np.zeros(0, t) for x, t in zip(out, kinds)]
        return pa.table({"query_id": cols[0], "tile": np.full(len(cols[0]), key[1].as_py(), np.int64), "vec_id": cols[1], "score": cols[2]})

    keys = ["dim", "cb", "qb"]
    parts = ask.groupBy(*keys).cogroup(cand.groupBy(*keys)).applyInArrow(tile, f"query_id long, tile long, vec_id long, score {score}")
    return tree_merge(parts, k, nc, [F.col("score").desc(), F.col("vec_id")])


def exact_topk(vectors: DataFrame, queries: Column, k: int = 10, scale: int = 1024, tile_bytes: int = TILE_BYTES) -> DataFrame:
    """query_id, rank, vec_id, score: the k rows of greatest integer inner product with each query row.

    Components become floor(scale * x).  ``queries``: a condition on the rows of ``vectors`` that picks the queries;
    all rows but those of the query's own id are candidates.  Ties go to the smaller vec_id; if fewer than k candidates
    exist, all are returned.  Rows with a null vec_id, a null vector, null or non-finite components take no part; vectors of
    another length than the query's are no candidates for it, and empty vectors score 0 with each other.  Equal rows of one
    vec_id count once.  An empty table gives an empty result; other columns are ignored.
    """
    ship(vectors.sparkSession)
    rows = (
        vectors.select("vec_id", "embedding", F.coalesce(queries, F.lit(False)).alias("is_query"))
        .where(F.col("vec_id").isNotNull() & finite(F.col("embedding")))
        .select("vec_id", "is_query", F.transform(F.col("embedding").cast("array<double>"), lambda x: F.floor(x * scale)).alias("v"))
        .withColumn("dim", F.size("v"))
    )
    return grid(rows, k, integer_product, "long", tile_bytes)
