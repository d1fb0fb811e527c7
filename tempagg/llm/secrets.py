"""Secrets in text: three fixed forms, and random strings told by how badly a tokenizer compresses them.

A tokenizer trained on prose and code spends few tokens on words and many on random strings.  A run of key-like
characters whose characters per token fall below a bound is a likely secret, unless it is of a known harmless form
(a digest in hex, base 64 or base 32, a UUID, a number) or an identifier of separate words that compress well themselves.
The bound is stricter for shorter runs, whose ratio says less.
"""

from __future__ import annotations

import base64
import hashlib
import re

import pyarrow as pa
from pyspark.sql import DataFrame

from tempagg.runtime import ship

# The forms of the three base kinds.
ASSIGN = r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]+"
HEX = r"[0-9a-f]+"
KINDS = ("assign", "access", "hex", "random")

CANDIDATE = r"(?<![\w+/=-])[A-Za-z0-9+/_-]{16,}={0,6}(?![\w+/=-])"
# Lengths in hex digits of MD5, SHA-1, SHA-224, SHA-256, SHA-384 and SHA-512.
DIGEST_SIZES = (32, 40, 56, 64, 96, 128)
MAX_CHARS_PER_TOKEN, SHORT, SHORT_MAX = 2.0, 20, 1.6
#: The same digests written in base 64 and base 32: (letters and digits, padding).  Those without padding need their name.
_PADDED_64 = frozenset((-(-n * 4 // 6), -(n // 2) % 3) for n in DIGEST_SIZES if (n // 2) % 3)
_PADDED_32 = frozenset((-(-n * 4 // 5), -(-(-n * 4 // 5)) % 8) for n in DIGEST_SIZES if (n // 2) % 5)
_NAMED = re.compile(r"(?i)(?:sha-?(?:1|224|256|384|512)|md5)[-:=]$")
_NAMED_WITHIN = re.compile(r"(?:md5|sha(?:1|224|256|384|512))-[A-Za-z0-9+/]+={0,2}\Z")
_UUID = re.compile(r"[0-9a-fA-F]{8}-(?:[0-9a-fA-F]{4}-){3}[0-9a-fA-F]{12}\Z")
_HEXED = re.compile(r"[0-9a-fA-F]+\Z")
_NUMBER = re.compile(r"(?:[0-9_/+=-]+|0[xX][0-9a-fA-F]+)\Z")
_IDENTIFIER = re.compile(r"(?:[a-z]+|[A-Z]+|[A-Z][a-z]+|[0-9]+)(?:[_/+-]+(?:[a-z]+|[A-Z]+|[A-Z][a-z]+|[0-9]+))+\Z")
_WORD = re.compile(r"[A-Za-z]+")


def known_form(s: str, before: str = "") -> bool:
    """A digest, a UUID or a number, with signs between its digits or not; ``before``: the text just before it.

    A digest is told by its length in hex, by length and padding in base 64 and base 32, or by its name before it.
    """
    if _UUID.match(s) or _NUMBER.match(s) or _HEXED.match(s) and len(s) in DIGEST_SIZES or _NAMED_WITHIN.match(s) or _NAMED.search(before):
        return True
    bare = s.rstrip("=")
    size = len(bare), len(s) - len(bare)
    return size in _PADDED_64 and not set("-_") & set(bare) or size in _PADDED_32 and not re.search(r"[^A-Z2-7]", bare)


class Scanner:
    """Spans of one text; built once a worker from the vocabulary's ranks."""

    def __init__(self, ranks: dict[bytes, int], pattern: str, max_ratio: float = MAX_CHARS_PER_TOKEN):
        import tiktoken

        self.tok = tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
        self.max_ratio = max_ratio
        self.assign = re.compile("(?ai)" + ASSIGN)
        self.access, self.hex, self.cand = re.compile(ACCESS), re.compile(HEX[:-1] + "{24,}"), re.compile(CANDIDATE)

    def base(self, text: str) -> list[tuple[int, int, str]]:
        out = [(m.start(), 0, m.end()) for m in self.assign.finditer(text) if len(m[2]) >= 6]
        if "AKIA" in text:
            out += [(m.start(), 1, m.end()) for m in self.access.finditer(text) if len(m[0]) >= 20]
        out += [(m.start(), 2, m.end()) for m in self.hex.finditer(text)]
        out.sort()
        return out

    def random(self, text: str, base: list) -> list[tuple[int, int, str]]:
        out = []
        for m in self.cand.finditer(text):
            s = m[0]
            if known_form(s, text[max(0, m.start() - 8) : m.start()]) or any(a < m.end() and m.start() < b for a, _, b in base):
                continue
            bound = self.max_ratio if len(s) >= SHORT else min(self.max_ratio, SHORT_MAX)
            if len(s) / len(self.tok.encode_ordinary(s)) < bound and not self.identifier(s):
                out.append((m.start(), 3, m.end()))
        return out

    def identifier(self, s: str) -> bool:
        """Words apart, each of one case, and plain numbers; without the signs between them the words compress well."""
        if not _IDENTIFIER.match(s):
            return False
        words = _WORD.findall(s)
        return sum(map(len, words)) / sum(len(self.tok.encode_ordinary(w)) for w in words) >= self.max_ratio


def _join(spans) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in spans)


def load_ranks(path: str) -> dict[bytes, int]:
    """Ranks of a vocabulary file: on each line a token in base 64 and its rank."""
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}


def secret_scan(docs: DataFrame, ranks_path: str, pattern: str, max_ratio: float = MAX_CHARS_PER_TOKEN) -> DataFrame:
    """Spans of secrets in each whole text: doc_id, n_assign, n_access, n_hex, base_sha256, spans, n_random, redacted.

    ``spans`` has kind:start:end by start, in code points, end exclusive, comma-joined; the base kinds are matched
    leftmost and without overlap each, the token-efficiency test adds spans of kind ``random`` that touch none of them.
    It takes runs of 16 key-like characters or more that stand apart: of under ``max_ratio`` characters a token from 20
    characters on, of under 1.6 below that.
    ``redacted`` is the text with every span replaced by its kind in brackets.  Null text counts as empty (and has empty
    spans); one row for each input row, repeated ones included; an empty table gives an empty result; other columns
    are ignored.  The vocabulary (of fixed size) is read on the driver and broadcast.
    """
    ship(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(load_ranks(ranks_path))

    def run(batches):
        scan = Scanner(shared.value, pattern, max_ratio)
        for batch in (b.slice(at, 512) for b in batches for at in range(0, len(b), 512)):
            rows = []
            for text in batch.column("text").to_pylist():
                text = text or ""
                base = scan.base(text)
                every = sorted(base + scan.random(text, base))
                n = [sum(k == i for _, k, _ in every) for i in range(4)]
                red, at = [], 0
                for a, k, b in every:
                    if b > at:
                        red += [text[at : max(a, at)], f"[{KINDS[k]}]"]
                        at = b
                red.append(text[at:])
                rows.append((*n[:3], hashlib.sha256(_join(base).encode()).hexdigest(), _join(every), n[3], "".join(red)))
            c = list(zip(*rows)) or [()] * 7
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *[pa.array(c[i], pa.int64()) for i in range(3)], pa.array(c[3], pa.string()), pa.array(c[4], pa.string()), pa.array(c[5], pa.int64()), pa.array(c[6], pa.string())], names=NAMES)

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string, n_random long, redacted string")


NAMES = ["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans", "n_random", "redacted"]
