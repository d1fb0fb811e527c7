"""The stateful processor of instant-grouped streams.  It travels to the workers by value: they need no copy of the package."""

from __future__ import annotations

import pandas as pd
from pyspark import cloudpickle
from pyspark.sql import types as T
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

FOREVER = 9223372036854775807
COLUMNS = ["key", "kind", "iv_start", "iv_end", "c", "sm"]


def _long_fields(*names: str) -> T.StructType:
    return T.StructType([T.StructField(n, T.LongType()) for n in names])


class InstantAggregator(StatefulProcessor):
    """Net changes by boundary in buckets of time; what lies before the threshold is closed, given out and forgotten.

    State of a key: the buckets ahead, each a map entry with its boundaries' changes; the sorted numbers of those buckets; the
    running totals and the frontier.  Only buckets that the threshold reaches are read, so closing intervals costs what is
    closed, not what is held.  A row that starts before the frontier is late: ``late`` reports, drops or fails.

    Threshold: the watermark less ``slack`` microseconds; or, with ``k``, the greatest start up to 2k+1 rows back, rows in the order of
    their ``seq``.  A row without start closes its key: no more rows will come.
    """

    def __init__(self, k: int | None = None, slack: int = 0, bucket: int = 3_600_000_000, late: str = "report"):
        self.k, self.slack, self.bucket, self.late = k, slack, bucket, late

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        lists = T.StructType([T.StructField(n, T.ArrayType(T.LongType())) for n in ("t", "c", "sm")])
        self.changes = handle.getMapState("changes", _long_fields("bucket"), lists)
        self.ahead = handle.getValueState("ahead", T.StructType([T.StructField("buckets", T.ArrayType(T.LongType()))]))
        self.now = handle.getValueState("now", _long_fields("frontier", "c", "sm", "high"))
        self.back = handle.getValueState("back", T.StructType([T.StructField("starts", T.ArrayType(T.LongType()))]))

    def _held(self) -> list:
        return list(self.ahead.get()[0]) if self.ahead.exists() else []

    def _add(self, found: dict) -> None:
        """Put new changes (boundary -> count, sum) to their buckets."""
        ahead, by = set(self._held()), {}
        for t, (c, v) in found.items():
            by.setdefault(t // self.bucket, {})[t] = (c, v)
        for b, new in by.items():
            if b in ahead:
                for t, c, v in zip(*self.changes.getValue((b,))):
                    old = new.get(t, (0, 0))
                    new[t] = (old[0] + c, old[1] + v)
            ts = sorted(new)
            self.changes.updateValue((b,), (ts, [new[t][0] for t in ts], [new[t][1] for t in ts]))
        self.ahead.update((sorted(ahead | set(by)),))

    def _close(self, key: str, before: int, for_good: bool = False) -> pd.DataFrame:
        """Give out every interval that ends before an instant; for good: all, the last without end."""
        frontier, c, sm, high = tuple(self.now.get()) if self.now.exists() else (0, 0, 0, 0)
        out, ahead = [], self._held()
        while ahead and (for_good or ahead[0] * self.bucket <= before):
            ts, cs, vs = self.changes.getValue((ahead[0],))
            n = 0
            while n < len(ts) and (for_good or ts[n] <= before):
                if ts[n] > frontier:
                    out.append((key, "interval", frontier, ts[n] - 1, c, sm))
                c, sm, frontier, n = c + cs[n], sm + vs[n], ts[n], n + 1
            if n < len(ts):
                if n:
                    self.changes.updateValue((ahead[0],), (ts[n:], cs[n:], vs[n:]))
                break
            self.changes.removeKey((ahead.pop(0),))
        if for_good:
            out.append((key, "interval", frontier, FOREVER, c, sm))
            frontier = FOREVER
        self.ahead.update((ahead,))
        self.now.update((frontier, c, sm, max(high, before)))
        return pd.DataFrame(out, columns=COLUMNS)

    def _wake(self, mark: int) -> None:
        """A timer for when the watermark has passed the next boundary."""
        ahead = self._held()
        if ahead:
            first = self.changes.getValue((ahead[0],))[0][0]
            self.handle.registerTimer(max(mark, (first + self.slack) // 1000) + 1)

    def handleInputRows(self, key, rows, timerValues):
        frontier = self.now.get()[0] if self.now.exists() else 0
        batch = pd.concat(list(rows))
        done = bool(batch["s"].isna().any())
        batch = batch[batch["s"].notna()]
        if self.k is not None:
            batch = batch.sort_values("seq")
        found, late, starts = {}, [], []
        high = self.now.get()[3] if self.now.exists() else 0
        if self.k is not None and self.back.exists():
            starts = list(self.back.get()[0])
        span = None if self.k is None else 2 * self.k + 1
        for s, e, v in zip(batch["s"].astype("int64").tolist(), batch["e"].astype("int64").tolist(), batch["v"].astype("int64").tolist()):
            if span is not None and len(starts) > span:
                high = max(high, starts.pop(0))
            if s < (frontier if span is None else max(frontier, high)):
                late.append((key[0], "late", s, e, 1, v))
                continue
            for t, c, x in ((s, 1, v), (e + 1, -1, -v)) if e < FOREVER else ((s, 1, v),):
                old = found.get(t, (0, 0))
                found[t] = (old[0] + c, old[1] + x)
            starts.append(s)
        if late and self.late == "fail":
            raise ValueError(f"{len(late)} rows of {key[0]!r} start before what has been given out, the first at {late[0][2]}")
        self._add(found)
        mark = timerValues.getCurrentWatermarkInMs() if span is None else 0
        if done:
            yield self._close(key[0], 0, for_good=True)
        elif span is None:
            if mark > 0:
                yield self._close(key[0], mark * 1000 - self.slack)
            self._wake(max(mark, 0))
        else:
            if len(starts) > span:
                high = max(high, max(starts[: len(starts) - span]))
                starts = starts[len(starts) - span :]
            self.back.update((starts,))
            yield self._close(key[0], high)
        if late and self.late == "report":
            yield pd.DataFrame(late, columns=COLUMNS)

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo):
        mark = timerValues.getCurrentWatermarkInMs()
        yield self._close(key[0], mark * 1000 - self.slack)
        self._wake(mark)

    def close(self) -> None:
        pass


cloudpickle.register_pickle_by_value(__import__(__name__, fromlist=["_"]))
