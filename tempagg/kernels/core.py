"""Faithful kernels: bucket list, aggregation tree, k-ordered tree, a row and a node at a time.

They take rows (start, end, state…) and give constant intervals in time order.  They count what the reference measures:
nodes allocated and held at once, nodes visited, intervals retired early and how many rows late.  Shards and splits run the
array forms in :mod:`tempagg.kernels.arrays`.  States are tuples of counters, merged
componentwise: "+" adds, "<" and ">" keep the least and the greatest, "|" joins bits.
"""

from __future__ import annotations

from collections import deque
from dataclasses import dataclass

INF = 9223372036854775807


def merger(ops: str):
    """Componentwise merge of two states; None is no value."""
    fs = {"+": lambda a, b: a + b, "<": min, ">": max, "|": lambda a, b: a | b}
    each = [fs[o] for o in ops]
    if ops == "+":
        return lambda a, b: (a[0] + b[0],)

    def merge(a, b):
        return tuple(y if x is None else x if y is None else f(x, y) for f, x, y in zip(each, a, b))

    return merge


def zero(ops: str) -> tuple:
    return tuple(0 if o == "+" else None for o in ops)


@dataclass
class Counters:
    rows: int = 0
    allocated: int = 0
    held: int = 0
    peak: int = 0
    visits: int = 0
    retired: int = 0
    latency: int = 0  # most rows between the arrival of an interval's cuts and its being given out
    waited: int = 0  # the same, summed over retired intervals
    depth: int = 0  # greatest number of nodes on a way down

    def grow(self, n: int) -> None:
        self.allocated += n
        self.held += n
        self.peak = max(self.peak, self.held)


class OrderViolation(ValueError):
    """A row starts before what has been given out already: the declared k is too small."""


class BucketList:
    """One element per constant interval, in order; each row is held against every element, one by one."""

    def __init__(self, ops: str = "+", lo: int = 0, hi: int = INF):
        self.merge, self.hi, self.n = merger(ops), hi, Counters()
        self.starts, self.ends, self.states = [lo], [hi], [zero(ops)]
        self.n.grow(1)

    def _split(self, i: int, t: int) -> None:
        """Cut element i so that its second part starts at t."""
        self.starts.insert(i + 1, t)
        self.ends.insert(i, t - 1)
        self.states.insert(i, self.states[i])
        self.n.grow(1)

    def add(self, s: int, e: int, state: tuple) -> None:
        self.n.rows += 1
        met = []
        for i, (a, b) in enumerate(zip(self.starts, self.ends)):
            if a <= e and b >= s:
                met.append(i)
        self.n.visits += len(self.starts)
        first, last = met[0], met[-1]
        if self.ends[last] > e:
            self._split(last, e + 1)
        if self.starts[first] < s:
            self._split(first, s)
            first, last = first + 1, last + 1
        for i in range(first, last + 1):
            self.states[i] = self.merge(self.states[i], state)

    def rows(self):
        yield from zip(self.starts, self.ends, self.states)


class Tree:
    """Binary tree over the time-line: a node splits where a row starts or ends, and a node covered wholly keeps the row.

    A node stores one split instant; its bounds follow from the path.  Nodes lie in parallel arrays, freed ones are
    used again.
    """

    def __init__(self, ops: str = "+", lo: int = 0, hi: int = INF, start: tuple | None = None):
        self.merge, self.lo, self.hi, self.n = merger(ops), lo, hi, Counters()
        self.none = zero(ops)
        self.at: list[int] = []  # first instant of the right child; -1: a leaf
        self.left: list[int] = []
        self.right: list[int] = []
        self.state: list[tuple] = []
        self.born: list[int] = []  # rows seen when the node came to be
        self.free: list[int] = []
        self.root = self._node(self.none if start is None else start)

    def _node(self, state: tuple) -> int:
        self.n.grow(1)
        if self.free:
            i = self.free.pop()
            self.at[i], self.left[i], self.right[i], self.state[i], self.born[i] = -1, -1, -1, state, self.n.rows
            return i
        for a, x in ((self.at, -1), (self.left, -1), (self.right, -1), (self.state, state), (self.born, self.n.rows)):
            a.append(x)
        return len(self.at) - 1

    def cut(self, t: int) -> None:
        """Make t the start of a constant interval."""
        i, lo, down = self.root, self.lo, 0
        while True:
            self.n.visits += 1
            down += 1
            if t == lo:
                return
            if self.at[i] < 0:
                self.n.depth = max(self.n.depth, down)
                self.left[i], self.right[i], self.at[i] = self._node(self.none), self._node(self.none), t
                return
            if t >= self.at[i]:
                i, lo = self.right[i], self.at[i]
            else:
                i = self.left[i]

    def add(self, s: int, e: int, state: tuple) -> None:
        self.n.rows += 1
        self.cut(s)
        if e < self.hi:
            self.cut(e + 1)
        todo = [(self.root, self.lo, self.hi)]
        while todo:
            i, lo, hi = todo.pop()
            self.n.visits += 1
            if s <= lo and hi <= e:
                self.state[i] = self.merge(self.state[i], state)
                continue
            m = self.at[i]
            if s < m:
                todo.append((self.left[i], lo, m - 1))
            if e >= m:
                todo.append((self.right[i], m, hi))

    def _walk(self, root: int, lo: int, hi: int, above: tuple, free: bool = False):
        todo = [(root, lo, hi, above)]
        while todo:
            i, a, b, up = todo.pop()
            state = self.merge(up, self.state[i])
            if self.at[i] < 0:
                if free:
                    self._retire(i)
                yield a, b, state
            else:
                todo.append((self.right[i], self.at[i], b, state))
                todo.append((self.left[i], a, self.at[i] - 1, state))
            if free:
                self.free.append(i)
                self.n.held -= 1

    def rows(self):
        yield from self._walk(self.root, self.lo, self.hi, self.none)


class KTree(Tree):
    """The tree for rows at most k places out of order: what later rows cannot reach is given out and freed.

    After each row, intervals that end before the start of the row 2k+1 places back are final.  With ``tight`` the row 2k
    places back is taken (for k >= 1), and the greatest start up to there.
    """

    def __init__(self, k: int, ops: str = "+", lo: int = 0, hi: int = INF, start: tuple | None = None, tight: bool = False):
        super().__init__(ops, lo, hi, start)
        self.k, self.tight, self.last = k, tight, deque()
        self.span = max(1, 2 * k if tight else 2 * k + 1)
        self.high = lo
        self.edge = hi  # where the earliest remaining interval is cut off; nothing before it can be given out

    def cut(self, t: int) -> None:
        super().cut(t)
        if self.lo < t < self.edge:
            self.edge = t

    def step(self, s: int, e: int, state: tuple):
        """Add a row; yields the intervals that it makes final."""
        if s < self.lo:
            raise OrderViolation(f"a row starts at {s}, but all before {self.lo} is final: the input is not {self.k}-ordered")
        self.add(s, e, state)
        self.last.append(s)
        if len(self.last) > self.span:
            old = self.last.popleft()
            self.high = max(self.high, old) if self.tight else old
            yield from self.collect(self.high)

    def _retire(self, leaf: int) -> None:
        """An interval is given out: count it, and the rows since the last of its cuts arrived."""
        self.n.retired += 1
        late = self.n.rows - self.born[leaf]
        self.n.waited += late
        self.n.latency = max(self.n.latency, late)

    def collect(self, before: int):
        """Give out every interval that ends before an instant."""
        if before < self.edge:
            return
        while self.at[self.root] >= 0:
            i = self.root
            m = self.at[i]
            if m <= before:  # the whole left half goes, the right half is the new root
                yield from self._walk(self.left[i], self.lo, m - 1, self.state[i], free=True)
                self.root = self.right[i]
                self.state[self.root] = self.merge(self.state[i], self.state[self.root])
                self.free.append(i)
                self.n.held -= 1
                self.lo = m
                continue
            up, above, parent = i, self.state[i], -1
            while self.at[self.left[up]] >= 0:
                parent, up = up, self.left[up]
                above = self.merge(above, self.state[up])
                self.n.visits += 1
            leaf, m = self.left[up], self.at[up]
            if m > before:
                self.edge = m
                return
            self._retire(leaf)
            yield self.lo, m - 1, self.merge(above, self.state[leaf])
            keep = self.right[up]
            self.state[keep] = self.merge(self.state[up], self.state[keep])
            if parent < 0:
                self.root = keep
            else:
                self.left[parent] = keep
            self.free += [leaf, up]
            self.n.held -= 2
            self.lo = m
        self.edge = self.hi


def run(kind: str, rows, ops: str = "+", lo: int = 0, hi: int = INF, start: tuple | None = None, k: int = 1, tight: bool = False):
    """Constant intervals of rows by kernel "list", "tree" or "ktree"; the generator's return value is the counters."""
    if kind == "ktree":
        t = KTree(k, ops, lo, hi, start, tight)
        for s, e, x in rows:
            yield from t.step(s, e, x)
        yield from t.rows()
        return t.n
    b = BucketList(ops, lo, hi) if kind == "list" else Tree(ops, lo, hi, start)
    if kind == "list" and start is not None:
        b.states[0] = start
    for s, e, x in rows:
        b.add(s, e, x)
    yield from b.rows()
    return b.n


def counted(kind: str, rows, **options) -> tuple[list, Counters]:
    """All intervals and the counters."""
    out, g = [], run(kind, rows, **options)
    while True:
        try:
            out.append(next(g))
        except StopIteration as stop:
            return out, stop.value
