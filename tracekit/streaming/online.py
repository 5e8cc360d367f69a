"""Thinning as fixes arrive: resumable per-trip state and Structured Streaming operators."""

from __future__ import annotations

import heapq
import math
import pickle

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracekit.functions import weights as W
from tracekit.operators.kernels import INF, _Chain, keep_count
from tracekit.operators.reliability import LEAST_GAP, LEAST_M


class SlidingState:
    """Sliding-window thinning in O(window) memory.  push() returns fixes that have become final."""

    def __init__(self, pct: float, window: int, weight: str):
        self.pct, self.window, self.weight = pct, window, weight
        self.n = self.size = self.late = 0
        self.kept: list[tuple] = []  # the window and the fix before it
        self.out = 0  # of the front of kept, already reported as final

    def push(self, seq: int, x: int, y: int, rel: float = 1.0) -> list[tuple]:
        if self.kept and seq <= self.kept[-1][0]:
            self.late += 1
            return []
        self.kept.append((seq, x, y, rel))
        self.n += 1
        self.size += 1
        k = self.kept
        if self.n > 2 and self.size > keep_count(self.n, self.pct):
            w = W.scalar(self.weight)
            _, _, at = min((w(*k[p - 1][1:3], *k[p][1:3], *k[p + 1][1:3]) * k[p][3], k[p][0], p) for p in range(max(1, len(k) - self.window), len(k) - 1))
            del k[at]
            self.size -= 1
        final = max(0, len(k) - (self.window - 1))
        done = k[self.out : final]
        self.out = max(self.out, final)
        if (spare := self.out - 1) > 0:  # one final fix stays as left neighbour
            del k[:spare]
            self.out -= spare
        return [f[:3] for f in done]

    def flush(self) -> list[tuple]:
        rest, self.out = self.kept[self.out :], len(self.kept)
        return [f[:3] for f in rest]


class GrowingState:
    """Incremental thinning; any earlier fix may be retracted, so push() returns ('+' or '-', fix) changes."""

    def __init__(self, pct: float, weight: str):
        self.pct = pct
        self.x, self.y, self.rel, self.heap = {}, {}, {}, []
        self.chain = _Chain(self.x, self.y, self.rel, weight, W.combine_scalar())
        self.n = self.size = self.late = 0
        self.last = None

    def _weigh(self, i):
        if (v := self.chain.weight(i)) < INF:
            self.chain.version[i] += 1
            heapq.heappush(self.heap, (v, i, self.chain.version[i]))

    def push(self, seq: int, x: int, y: int, rel: float = 1.0) -> list[tuple]:
        if self.last is not None and seq <= self.last:
            self.late += 1
            return []
        self.x[seq], self.y[seq], self.rel[seq] = x, y, rel
        self.chain.append(seq, self.last)
        before, self.last = self.last, seq
        self.n += 1
        self.size += 1
        changes = [("+", (seq, x, y))]
        if self.n > 2:
            self._weigh(before)
            if self.size > keep_count(self.n, self.pct):
                while True:
                    _, j, v = heapq.heappop(self.heap)
                    if j in self.chain.prev and self.chain.version[j] == v:
                        break
                gone = (j, self.x[j], self.y[j])
                for m in self.chain.drop(j):
                    self._weigh(m)
                del self.x[j], self.y[j], self.rel[j], self.chain.version[j]
                self.size -= 1
                changes.append(("-", gone))
        return changes

    def __getstate__(self):
        c = self.chain
        return (self.pct, self.x, self.y, self.rel, self.heap, self.n, self.size, self.late, self.last, c.prev, c.next, dict(c.version))

    def __setstate__(self, s):
        self.pct, self.x, self.y, self.rel, self.heap, self.n, self.size, self.late, self.last, prev, after, version = s
        self._parts = (prev, after, version)

    def revive(self, weight: str) -> GrowingState:
        self.chain = _Chain(self.x, self.y, self.rel, weight, W.combine_scalar())
        self.chain.prev, self.chain.next = self._parts[:2]
        self.chain.version.update(self._parts[2])
        return self


class ReliabilityWindow:
    """Reliability of fixes that arrive in order, equal to :func:`tracekit.operators.reliability.reliability`.

    A fix's value is known once k more fixes have come (k/2 for its neighbours' densities), or at the trip's end.
    push() and flush() return (seq, x, y, reliability); O(k) memory.
    """

    def __init__(self, k: int = 4, kp: int = 1):
        self.half, self.kp = k // 2, kp
        self.fixes: list[tuple] = []  # (seq, x, y, seconds)
        self.next = 0

    def _apart(self, i: int, j: int) -> float:
        dx, dy = float(self.fixes[j][1] - self.fixes[i][1]), float(self.fixes[j][2] - self.fixes[i][2])
        return math.sqrt(dx * dx + dy * dy) / 1000.0

    def _around(self, i: int) -> list[int]:
        return [j for j in range(i - self.half, i + self.half + 1) if j != i and 0 <= j < len(self.fixes)]

    @staticmethod
    def _mean(values):
        values = [v for v in values if v is not None]
        return sum(values) / len(values) if values else None

    def _density(self, i: int) -> float:
        mean = self._mean([self._apart(i, j) for j in self._around(i)])
        return 1.0 / max(LEAST_M if mean is None else mean, LEAST_M)

    def _speed(self, i: int):
        terms = []
        for j in range(i - 1, max(-1, i - 1 - self.kp), -1):
            gap = abs(self.fixes[i][3] - self.fixes[j][3])
            terms.append(self._apart(j, i) / gap if gap > 0 else None)
        return self._mean(terms)

    def _release(self) -> tuple:
        i, value = self.next, 1.0
        for measure in (self._density, self._speed):
            own, mean = measure(i), self._mean([measure(j) for j in self._around(i)])
            if own is not None and mean is not None:
                value *= 1.0 / max(abs(own - mean), LEAST_GAP)
        out = (*self.fixes[i][:3], value)
        self.next += 1
        if (spare := self.next - 2 * self.half - self.kp) > 0:
            del self.fixes[:spare]
            self.next -= spare
        return out

    def push(self, seq: int, x: int, y: int, t_s: float) -> list[tuple]:
        if self.fixes and seq <= self.fixes[-1][0]:
            return []
        self.fixes.append((seq, x, y, t_s))
        return [self._release() for _ in range(len(self.fixes) - self.next - 2 * self.half)]

    def flush(self) -> list[tuple]:
        return [self._release() for _ in range(len(self.fixes) - self.next)]


def thin_stream(fixes: DataFrame, method: str = "sliding", pct: float = 80, window: int = 16, weight: str = "norm_linear", delay_s: float | None = None, timeout_s: float | None = None, reliable: bool = False, k: int = 4, kp: int = 1) -> DataFrame:
    """Streaming thinning of (traj_id, seq, x_mm, y_mm [, ts [, t_s]]).

    sliding: append mode, rows are final.  incremental: update mode, rows are '+'/'-' changes.  reliable: the weight is
    multiplied by the fix's reliability (needs t_s), so that k more fixes must come before a fix is thinned.

    A row with null coordinates ends its trip: the rest of the window is final and the state is dropped; it must not
    come before the trip's last micro-batch.  timeout_s (needs delay_s and a timestamp ts): a trip also ends once the
    stream's watermark, delay_s behind its newest ts, is timeout_s past the trip's newest ts; rows older than the
    watermark are dropped by Spark.

    Fixes may arrive in any order.  They wait in the trip's state and are thinned in order of seq: with delay_s once the
    trip's newest ts is more than delay_s seconds past theirs; without, at the trip's end.  A fix behind the last one
    thinned, or repeating a seq, comes out as a row with op 'late' and is not thinned.  State is one pickled value per
    trip: the waiting fixes, O(k) for reliability, and O(window) for sliding, the kept fixes for incremental.
    """
    sliding = method == "sliding"

    def update(key, frames, state):
        s, near, waiting, newest = pickle.loads(state.get[0]) if state.exists else (SlidingState(pct, window, weight) if sliding else GrowingState(pct, weight), ReliabilityWindow(k, kp), [], float("-inf"))
        if state.exists and not sliding:
            s.revive(weight)
        rows, ended = [], state.hasTimedOut
        if not ended:
            pdf = pd.concat(list(frames), ignore_index=True)
            ended = bool(pdf["x_mm"].isna().any())
            pdf = pdf.dropna(subset=["x_mm"])
            waiting += zip(*(pdf[c].astype(kind).tolist() for c, kind in (("seq", "int64"), ("x_mm", "int64"), ("y_mm", "int64"), ("s", "float64"), ("t_s", "float64"))))
            waiting.sort(key=lambda f: f[0])
            newest = max([newest, *pdf["s"].dropna()])
        ready = 0
        if ended:
            ready = len(waiting)
        elif delay_s is not None:
            ready = next((i for i, f in enumerate(waiting) if not f[3] < newest - delay_s), len(waiting))

        def feed(fix):
            late = s.late
            got = s.push(*fix)
            rows.extend([("late", *fix[:3])] if s.late > late else [("+", *g) for g in got] if sliding else [(c, *f) for c, f in got])

        for seq, x, y, _, t in waiting[:ready]:
            if not reliable:
                feed((seq, x, y))
            elif near.fixes and seq <= near.fixes[-1][0]:
                rows.append(("late", seq, x, y))
            else:
                for fix in near.push(seq, x, y, t):
                    feed(fix)
        del waiting[:ready]
        if ended:
            for fix in near.flush():
                feed(fix)
            rows += [("+", *g) for g in s.flush()] if sliding else []
            state.remove()
        else:
            state.update((pickle.dumps((s, near, waiting, newest)),))
            if timeout_s is not None:
                state.setTimeoutTimestamp(max(int((max(newest, 0.0) + timeout_s) * 1000), state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame({"traj_id": [key[0]] * len(rows), "op": [r[0] for r in rows], "seq": [r[1] for r in rows], "x_mm": [r[2] for r in rows], "y_mm": [r[3] for r in rows]}).astype({"traj_id": "int64", "seq": "int64", "x_mm": "int64", "y_mm": "int64"})

    if timeout_s is not None:
        fixes = fixes.withWatermark("ts", f"{delay_s or 0} seconds")
    ts = F.col("ts") if delay_s is not None else F.lit(None)
    rows = fixes.select("traj_id", "seq", "x_mm", "y_mm", ts.cast("double").alias("s"), (F.col("t_s") if reliable else F.lit(None)).cast("double").alias("t_s"), *(["ts"] if timeout_s is not None else []))
    return rows.groupBy("traj_id").applyInPandasWithState(update, "traj_id long, op string, seq long, x_mm long, y_mm long", "state binary", "append" if sliding else "update", "NoTimeout" if timeout_s is None else "EventTimeTimeout")


def settle(changes: DataFrame) -> DataFrame:
    """What remains after all '+' and '-' changes; 'late' rows are none."""
    sign = F.sum(F.when(F.col("op") == "+", 1).when(F.col("op") == "-", -1).otherwise(0))
    return changes.groupBy("traj_id", "seq", "x_mm", "y_mm").agg(sign.alias("_n")).where("_n > 0").drop("_n")
