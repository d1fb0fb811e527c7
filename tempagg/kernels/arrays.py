"""The same kernels over NumPy arrays, many rows at a time: what shards and splits run.

States come as columns; a column of least, greatest or joined bits has a second one that says where there is a value.
The faithful kernels, which count node by node, are in :mod:`tempagg.kernels.core`.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa

INF = 9223372036854775807
_LEAST = -INF - 1
#: merge of a state column -> (ufunc, value that changes nothing)
MERGE = {"+": (np.add, 0), "<": (np.minimum, INF), ">": (np.maximum, _LEAST), "|": (np.bitwise_or, 0), "?": (np.logical_or, False)}
CHUNK = 1 << 18


def layout(ops: str) -> str:
    """Columns held for some states: each that can be without value is followed by a mark."""
    return "".join(o if o == "+" else o + "?" for o in ops)


def columns(ops: str, arrays: list) -> list[np.ndarray]:
    """State columns of an Arrow batch, laid out."""
    out = []
    for o, a in zip(ops, arrays):
        a = a.combine_chunks() if isinstance(a, pa.ChunkedArray) else a
        a = pa.concat_arrays(a.chunks) if isinstance(a, pa.ChunkedArray) else a
        if pa.types.is_decimal(a.type):
            out.append(np.array([int(x) for x in a.to_pylist()], object))
            continue
        if o == "+":
            out.append(a.to_numpy(zero_copy_only=False).astype(np.int64))
        else:
            out.append(a.fill_null(MERGE[o][1]).to_numpy(zero_copy_only=False).astype(np.int64))
            out.append(~a.is_null().to_numpy(zero_copy_only=False))
    return out


def arrow(ops: str, cols: list[np.ndarray], kinds: list[pa.DataType]) -> list[pa.Array]:
    """Laid out columns as Arrow arrays again."""
    out, i = [], 0
    for o, kind in zip(ops, kinds):
        if pa.types.is_decimal(kind):
            out.append(pa.array([None if x is None else __import__("decimal").Decimal(int(x)) for x in cols[i]], kind))
        elif o == "+":
            out.append(pa.array(cols[i], kind))
        else:
            out.append(pa.array(cols[i], kind, mask=~cols[i + 1]))
            i += 1
        i += 1
    return out


def empty(ops: str, n: int, like: list[np.ndarray] | None = None) -> list[np.ndarray]:
    """n states without any row."""
    out = []
    for i, o in enumerate(layout(ops)):
        kind = object if like is not None and like[i].dtype == object else bool if o == "?" else np.int64
        out.append(np.full(n, MERGE[o][1], kind))
    return out


def fold(ops: str, s: np.ndarray, e: np.ndarray, cols: list[np.ndarray]):
    """Rows of equal intervals merged into one."""
    if len(s) < 2:
        return s, e, cols
    order = np.lexsort((e, s))
    s, e = s[order], e[order]
    new = np.concatenate([[True], (s[1:] != s[:-1]) | (e[1:] != e[:-1])])
    if new.all():
        return s, e, [c[order] for c in cols]
    at = np.flatnonzero(new)
    return s[at], e[at], [MERGE[o][0].reduceat(c[order], at) for o, c in zip(layout(ops), cols)]


def shape(priority: np.ndarray) -> tuple[np.ndarray, np.ndarray, int, np.ndarray, np.ndarray]:
    """(left, right, root, lower, upper) of the binary tree over sorted cuts in which the cut of least priority splits first.

    With the order of arrival as priority this is the tree that inserting cuts one by one gives.  Inner node i splits at cut i;
    u + j is the leaf before cut j, of u cuts.  ``lower``, ``upper``: the leaves that a node has below it, its end exclusive.
    """
    u = len(priority)
    left, right, stack = list(range(u, 2 * u)), list(range(u + 1, 2 * u + 1)), []
    before, after = [-1] * u, [u] * u
    p = priority.tolist()
    for i, x in enumerate(p):
        last = -1
        while stack and p[stack[-1]] > x:
            last = stack.pop()
            after[last] = i
        if last >= 0:
            left[i] = last
        if stack:
            before[i] = stack[-1]
            right[stack[-1]] = i
        stack.append(i)
    leaf = np.arange(u + 1)
    lower, upper = np.concatenate([np.array(before, np.int64) + 1, leaf]), np.concatenate([np.array(after, np.int64) + 1, leaf + 1])
    return np.array(left, np.int64), np.array(right, np.int64), stack[0] if stack else 0, lower, upper


def meeting(priority: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The lowest node above all leaves a to b - 1, for many (a, b): of the cuts between them the one of least priority."""
    u = len(priority)
    node, cuts = u + a, b - a - 1
    power = np.frexp(cuts.astype(np.float64))[1] - 1  # of the greatest power of two up to it; -1 for none
    least = np.arange(u)  # of the cuts from i on, as many as that power says
    for k in range(int(power.max(initial=-1)) + 1):
        at = np.flatnonzero(power == k)
        x, y = least[a[at]], least[b[at] - 1 - (1 << k)]
        node[at] = np.where(priority[x] <= priority[y], x, y)
        x, y = least[: max(0, len(least) - (1 << k))], least[1 << k :]
        least = np.where(priority[x] <= priority[y], x, y)
    return node


def balanced(u: int) -> np.ndarray:
    """Priorities that make a tree of u sorted cuts balanced: medians first."""
    i = np.arange(1, u + 1)
    return -np.log2(np.maximum(1, i & -i)).astype(np.int64)


def cuts_of(s: np.ndarray, e: np.ndarray, lo: int, hi: int, more: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(sorted distinct cuts after ``lo``, when each first came) of rows in their order."""
    t = np.empty(2 * len(s), np.int64)
    t[0::2] = s
    t[1::2] = np.where(e < hi, e, lo - 1) + 1  # no cut where a row lasts to the end
    if more is not None:
        t = np.concatenate([t, more])
    keys, first = np.unique(t, return_index=True)
    keep = keys > lo
    return keys[keep], first[keep]


def tree(ops: str, s: np.ndarray, e: np.ndarray, cols: list[np.ndarray], lo: int, hi: int, start: list | None = None, order: str = "arrival", more: np.ndarray | None = None):
    """(starts, states, nodes, visits): constant intervals of rows by the aggregation tree, in linear arrays.

    A row stays at the greatest nodes that it covers and is not passed on below; states are merged from the root down at the
    end.  However deep the tree is, neither takes a pass a level (``visits`` counts them all the same).  ``order``: "arrival" or "balanced"; ``more``: further cuts; ``start``: the root's state.
    """
    keys, first = cuts_of(s, e, lo, hi, more)
    u, kinds = len(keys), layout(ops)
    priority = balanced(u) if order == "balanced" else first
    left, right, root, lowest, highest = shape(priority)
    state = empty(ops, 2 * u + 2, cols)  # the last one stands above the root and holds nothing
    if start is not None:
        for c, x in zip(state, start):
            c[root] = x
    above = np.full(2 * u + 2, 2 * u + 1)
    above[left], above[right] = np.arange(u), np.arange(u)
    a = np.searchsorted(keys, s, "right")
    b = np.where(e < hi, np.searchsorted(keys, np.where(e < hi, e, 0) + 1, "left") + 1, u + 1)
    top = meeting(priority, a, b)
    visits = 0
    for at in range(0, len(s), CHUNK):
        row = np.arange(at, min(len(s), at + CHUNK))
        node = top[row]  # from the root to there a row has one way
        lower, upper = lowest[node], highest[node]
        while len(row):
            visits += len(row)
            whole = (a[row] <= lower) & (upper <= b[row])
            for o, c, x in zip(kinds, state, cols):
                MERGE[o][0].at(c, node[whole], x[row[whole]])
            row, node, lower, upper = row[~whole], node[~whole], lower[~whole], upper[~whole]
            mid = node + 1
            l, r = a[row] < mid, b[row] > mid  # noqa: E741
            row, node, lower, upper = np.concatenate([row[l], row[r]]), np.concatenate([left[node[l]], right[node[r]]]), np.concatenate([lower[l], mid[r]]), np.concatenate([mid[l], upper[r]])
    depth = np.ones(2 * u + 2, np.int64)
    depth[-1] = 0
    while (above <= 2 * u).any():  # each node takes what twice as many above it hold, time and again
        for o, c in zip(kinds, state):
            c[:] = MERGE[o][0](c, c[above])
        depth += depth[above]
        above = above[above]
    return np.concatenate([[lo], keys]), [c[u : 2 * u + 1] for c in state], 2 * u + 1, visits + int((depth[top] - 1).sum())


class BucketList:
    """One element per constant interval in arrays; each row is compared with every element, a vector at a time."""

    def __init__(self, ops: str, lo: int, hi: int, like: list[np.ndarray] | None = None):
        self.kinds, self.hi, self.n, self.visits = layout(ops), hi, 1, 0
        self.rows_in = 0
        self.starts = np.full(64, INF, np.int64)
        self.starts[0] = lo
        self.states = empty(ops, 64, like)

    def _cut(self, t: int) -> int:
        self.visits += self.n
        i = int(np.count_nonzero(self.starts[: self.n] < t))
        if i < self.n and self.starts[i] == t:
            return i
        if self.n == len(self.starts):
            self.starts = np.concatenate([self.starts, np.full(self.n, INF, np.int64)])
            self.states = [np.concatenate([c, c]) for c in self.states]
        self.starts[i + 1 : self.n + 1] = self.starts[i : self.n]
        self.starts[i] = t
        for c in self.states:
            c[i + 1 : self.n + 1] = c[i : self.n]
            c[i] = c[i - 1]
        self.n += 1
        return i

    def add(self, s: int, e: int, state: list) -> None:
        self.rows_in += 1
        i = self._cut(s)
        j = self._cut(e + 1) if e < self.hi else self.n
        for o, c, x in zip(self.kinds, self.states, state):
            c[i:j] = MERGE[o][0](c[i:j], x)

    def rows(self):
        return self.starts[: self.n], [c[: self.n] for c in self.states]


class KTree:
    """The k-ordered tree a batch at a time: after each batch all that later rows cannot reach is given out and let go.

    The threshold is the greatest start up to 2k+1 rows back (2k with ``tight``, for k >= 1); what it holds between batches are
    the rows that reach beyond the threshold.  A row below the threshold when it comes proves that the input is not k-ordered.
    """

    def __init__(self, k: int, ops: str, lo: int, hi: int, start: list | None = None, tight: bool = False):
        self.ops, self.lo, self.hi, self.start = ops, lo, hi, start
        self.span = max(1, 2 * k if tight else 2 * k + 1)
        self.back, self.high = np.zeros(0, np.int64), lo
        self.live: tuple | None = None
        self.peak = 0

    def late(self, s: np.ndarray) -> np.ndarray:
        """Which rows of the next batch come too late; call before :meth:`feed`, which must not get those."""
        run = np.concatenate([self.back, s])
        passed = np.full(len(run), self.high, np.int64)
        if len(run) > self.span + 1:
            passed[self.span + 1 :] = np.maximum(self.high, np.maximum.accumulate(run[: -self.span - 1]))
        return s < passed[len(self.back) :]

    def _merged(self, s, e, cols):
        if self.live is not None:
            s, e, cols = np.concatenate([self.live[0], s]), np.concatenate([self.live[1], e]), [np.concatenate(x) for x in zip(self.live[2], cols)]
        return fold(self.ops, s, e, cols)

    def feed(self, s: np.ndarray, e: np.ndarray, cols: list[np.ndarray]):
        """(starts, ends, states) that the batch makes final, or None."""
        run = np.concatenate([self.back, s])
        if len(run) > self.span:
            self.high = max(self.high, int(run[: -self.span].max()))
        self.back = run[max(0, len(run) - self.span) :]
        self.live = self._merged(s, e, cols)
        return self._close(self.high) if self.high > self.lo else None

    def _close(self, before: int):
        s, e, cols = self.live
        starts, states, nodes, _ = tree(self.ops, s, e, cols, self.lo, self.hi, self.start, "balanced")
        self.peak = max(self.peak, nodes)
        done = int(np.searchsorted(starts, before, "right")) - 1  # intervals whose next one starts by the threshold
        if done < 1:
            return None
        self.lo = int(starts[done])
        keep = e >= self.lo
        self.live = fold(self.ops, np.maximum(s[keep], self.lo), e[keep], [c[keep] for c in cols])
        return starts[:done], starts[1 : done + 1] - 1, [c[:done] for c in states]

    def finish(self, like: list[np.ndarray] | None = None):
        s, e, cols = self.live if self.live is not None else (np.zeros(0, np.int64), np.zeros(0, np.int64), empty(self.ops, 0, like))
        starts, states, nodes, _ = tree(self.ops, s, e, cols, self.lo, self.hi, self.start, "balanced")
        self.peak = max(self.peak, nodes)
        return starts, np.concatenate([starts[1:] - 1, [self.hi]]), states
