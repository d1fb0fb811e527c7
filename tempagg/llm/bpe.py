"""Byte-level BPE: whole pre-tokens by a minimal perfect hash, the others by a heap over linked bytes.

Both tiers give what the merge ranks prescribe.  The first tier is right for a pre-token in the vocabulary because the
reference encoder, too, looks a whole pre-token up before merging.
"""

from __future__ import annotations

import hashlib
import heapq
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from tempagg.llm.secrets import load_ranks
from tempagg.runtime import ship

CACHE = 500_000


class PerfectHash:
    """A minimal perfect hash of byte strings: hash, displace, and one slot a key; a look-up compares one key."""

    def __init__(self, ranks: dict[bytes, int]):
        keys = list(ranks)
        self.n = max(1, len(keys))
        self.m = max(1, self.n // 3)
        buckets: list[list[bytes]] = [[] for _ in range(self.m)]
        for k in keys:
            buckets[zlib.crc32(k) % self.m].append(k)
        self.shift = [0] * self.m
        self.keys: list = [None] * self.n
        self.ids = np.full(self.n, -1, np.int64).tolist()
        for b in sorted(range(self.m), key=lambda i: -len(buckets[i])):
            pairs = [self._pair(k) for k in buckets[b]]
            d = 0
            while pairs:
                at = [self._slot(x, y, d) for x, y in pairs]
                if len(set(at)) == len(at) and all(self.keys[a] is None for a in at):
                    break
                d += 1
            self.shift[b] = d
            for k, (x, y) in zip(buckets[b], pairs):
                a = self._slot(x, y, d)
                self.keys[a], self.ids[a] = k, ranks[k]

    @staticmethod
    def _pair(k: bytes) -> tuple[int, int]:
        h = hash_bytes(k)
        return h & 0xFFFFFFFF, h >> 32

    def _slot(self, x: int, y: int, d: int) -> int:
        return (((x + d * (y | 1)) * 0x9E3779B97F4A7C15 & 0xFFFFFFFFFFFFFFFF) >> 32) % self.n

    def get(self, k: bytes) -> int | None:
        x, y = self._pair(k)
        a = self._slot(x, y, self.shift[zlib.crc32(k) % self.m])
        return self.ids[a] if self.keys[a] == k else None


def hash_bytes(k: bytes) -> int:
    return int.from_bytes(hashlib.blake2b(k, digest_size=8).digest(), "little")


def merge(piece: bytes, get) -> list[int]:
    """Ids of a piece by merging, least rank first, leftmost on ties; ``get``: the rank of a byte string or None."""
    n = len(piece)
    nxt, prv = list(range(1, n + 1)), list(range(-1, n - 1))
    end = list(range(1, n + 1))  # where the token that starts here ends; 0: merged away
    heap = []
    for i in range(n - 1):
        r = get(piece[i : i + 2])
        if r is not None:
            heap.append((r, i, i + 2))
    heapq.heapify(heap)
    while heap:
        _, i, e = heapq.heappop(heap)
        j = nxt[i]
        if not end[i] or j >= n or end[j] != e or end[i] != j:
            continue
        end[i], end[j] = e, 0
        k = nxt[i] = nxt[j]
        if k < n:
            prv[k] = i
            r = get(piece[i : end[k]])
            if r is not None:
                heapq.heappush(heap, (r, i, end[k]))
        p = prv[i]
        if p >= 0:
            r = get(piece[p:e])
            if r is not None:
                heapq.heappush(heap, (r, p, e))
    out, i = [], 0
    while i < n:
        out.append(get(piece[i : end[i]]))
        i = nxt[i]
    return out


class Codec:
    """Encoder and decoder over one vocabulary; whole pre-tokens met before are remembered, up to CACHE of them."""

    def __init__(self, ranks: dict[bytes, int], pattern: str):
        import regex

        self.split = regex.compile(pattern).findall
        self.table = PerfectHash(ranks)
        self.get = ranks.get
        self.bytes = {i: t for t, i in ranks.items()}
        self.seen: dict[str, list[int]] = {}

    def piece(self, s: str) -> list[int]:
        raw = s.encode("utf-8", "surrogatepass")
        whole = self.table.get(raw)
        return [whole] if whole is not None else merge(raw, self.get)

    def encode(self, text: str) -> list[int]:
        seen, out = self.seen, []
        for s in self.split(text):
            ids = seen.get(s)
            if ids is None:
                if len(seen) >= CACHE:
                    seen.clear()
                ids = seen[s] = self.piece(s)
            out += ids
        return out

    def decode(self, ids: list[int]) -> bytes:
        return b"".join(map(self.bytes.__getitem__, ids))


_CODECS: dict[tuple, Codec] = {}


def codec(key: tuple, ranks: dict[bytes, int], pattern: str) -> Codec:
    """The worker's codec for a vocabulary, built once a process."""
    if key not in _CODECS:
        _CODECS.clear()
        _CODECS[key] = Codec(ranks, pattern)
    return _CODECS[key]


def bpe_encode(docs: DataFrame, ranks_path: str, pattern: str) -> DataFrame:
    """doc_id, ids (array of int) and decoded (the bytes the ids stand for), of every whole text.

    Null text counts as empty (no ids); one row for each input row; other columns are ignored; an empty table gives
    an empty result.  Special tokens are ordinary text.  The vocabulary (of fixed size) is broadcast.
    """
    spark = docs.sparkSession
    ship(spark)
    ranks = load_ranks(ranks_path)
    key = (ranks_path, len(ranks), pattern)
    shared = spark.sparkContext.broadcast(ranks)

    def run(batches):
        c = codec(key, shared.value, pattern)
        for batch in batches:
            ids = batch.column("doc_id").to_pylist()
            text = batch.column("text")
            for at in range(0, len(ids), 256):
                rows = [c.encode(t or "") for t in text[at : at + 256].to_pylist()]
                yield pa.RecordBatch.from_arrays([pa.array(ids[at : at + 256], pa.int64()), pa.array(rows, pa.list_(pa.int32())), pa.array([c.decode(r) for r in rows], pa.binary())], names=["doc_id", "ids", "decoded"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, ids array<int>, decoded binary")
