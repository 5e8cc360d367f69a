"""Order-dependent thinning of one trace, over whole-millimetre coordinates; no Spark here.

Each kernel returns (kept indices in order, log, counters).  log: (index dropped, arrivals seen at that time).
"""

from __future__ import annotations

import bisect
import heapq
import math
from collections import defaultdict

import numpy as np

from tracekit.functions import weights as W

INF = float("inf")


def keep_count(n: int, pct: float) -> int:
    """Fixes left of n when pct percent go: floor in whole parts per million, two at least."""
    return max(2, n * _share(pct) // 1_000_000)


def _share(pct: float) -> int:
    """What stays, in whole parts per million."""
    return 1_000_000 - round(pct * 10_000)


class _Chain:
    """Doubly linked fixes of a stream, known by any numbers, with lazily invalidated weights."""

    def __init__(self, x, y, rel, weight: str, joint):
        self.x, self.y, self.rel, self.w, self.joint = x, y, rel, W.scalar(weight), joint
        self.prev, self.next, self.version = {}, {}, defaultdict(int)
        self.evaluated = 0

    def weight(self, i: int) -> float:
        a, b = self.prev.get(i), self.next.get(i)
        if a is None or b is None:
            return INF
        self.evaluated += 1
        g = self.w(self.x[a], self.y[a], self.x[i], self.y[i], self.x[b], self.y[b])
        return g if self.rel is None else self.joint(g, self.rel[i])

    def append(self, i: int, tail) -> None:
        self.prev[i], self.next[i] = tail, None
        if tail is not None:
            self.next[tail] = i

    def drop(self, i: int):
        a, b = self.prev.pop(i), self.next.pop(i)
        self.version[i] += 1
        self.next[a], self.prev[b] = b, a
        return a, b


#: prev of a fix that was dropped; NONE: no neighbour on that side.
NONE, GONE = -1, -2


def spread(width, first):
    """Rows of so many entries each: the row of every entry, and first[row] counted on within the row."""
    row = np.repeat(np.arange(len(width)), width)
    return row, np.arange(len(row)) + (first - (np.cumsum(width) - width))[row]


class _Trace:
    """Doubly linked fixes of a whole trace with lazily invalidated weights."""

    def __init__(self, x, y, rel, weight: str, joint):
        n = len(x)
        self.prev, self.next, self.version = [GONE] * n, [NONE] * n, [0] * n
        self.weigh, self.evaluated = _weigher(x, y, rel, W.scalar(weight), joint), 0

    def append(self, i: int, tail: int) -> None:
        self.prev[i] = tail
        if tail >= 0:
            self.next[tail] = i

    def push(self, heap, i: int) -> None:
        """A fresh weight for a fix that has both neighbours."""
        a, b = self.prev[i], self.next[i]
        if a >= 0 and b >= 0:
            self.evaluated += 1
            w = self.weigh(a, i, b)
            if w < INF:
                v = self.version[i] = self.version[i] + 1
                heapq.heappush(heap, (w, i, v))

    def drop(self, i: int):
        a, b = self.prev[i], self.next[i]
        self.prev[i] = GONE
        self.next[a], self.prev[b] = b, a
        return a, b


def _weigher(x, y, rel, scalar, joint):
    """weight(before, fix, after) of fix numbers; the usual weight, alone or times reliability, without nested calls."""
    if scalar is not W.NORM_LINEAR:
        if rel is None:
            return lambda a, i, b: scalar(x[a], y[a], x[i], y[i], x[b], y[b])
        return lambda a, i, b: joint(scalar(x[a], y[a], x[i], y[i], x[b], y[b]), rel[i])
    sqrt, atan2 = math.sqrt, math.atan2

    def norm_linear(a, i, b):
        px, py = x[i], y[i]
        ux, uy, vx, vy = px - x[a], py - y[a], x[b] - px, y[b] - py
        fx, fy, gx, gy = float(ux), float(uy), float(vx), float(vy)
        s1, s2 = sqrt(fx * fx + fy * fy) / 1000.0, sqrt(gx * gx + gy * gy) / 1000.0
        total = s1 + s2
        return s1 * s2 * abs(atan2(ux * vy - uy * vx, ux * vx + uy * vy)) / total if total > 0 else 0.0

    if rel is None:
        return norm_linear
    return lambda a, i, b: joint(norm_linear(a, i, b), rel[i])


def _clean(rel):
    return None if rel is None else [1.0 if r is None or r != r else r for r in rel]


def incremental(x, y, pct: float = 0, weight: str = "norm_linear", rel=None, joint=None, capacity: int | None = None):
    """Growing window: after each arrival, if more is kept than the ratio allows, the least weight of all goes."""
    c = _Trace(x, y, _clean(rel), weight, joint or W.combine_scalar())
    heap, log, n, size, pops = [], [], len(x), 0, 0
    push, prev, version, pop, share = c.push, c.prev, c.version, heapq.heappop, _share(pct)
    for i in range(n):
        c.append(i, i - 1)
        size += 1
        if i < 2:
            continue
        push(heap, i - 1)
        if size > (capacity or max(2, (i + 1) * share // 1_000_000)):
            while True:
                _, j, v = pop(heap)
                pops += 1
                if version[j] == v and prev[j] != GONE:
                    break
            a, b = c.drop(j)
            size -= 1
            log.append((j, i + 1))
            push(heap, a)
            push(heap, b)
    return _walk(c, n), log, {"weights": c.evaluated, "pops": pops, "vetoes": 0, "crossing_tests": 0}


def sliding(x, y, pct: float = 0, window: int = 16, weight: str = "norm_linear", rel=None, joint=None, capacity: int | None = None):
    """As incremental, but only the last `window` kept fixes, the newest included, are searched.

    The window is a heap whose entries go stale as weights change or fixes leave it; stale ones are thrown away when
    they come up, and all of them once the heap holds four windows, so an arrival costs O(log window).
    """
    if window < 3:
        raise ValueError("a window of three fixes at least is needed")
    c = _Trace(x, y, _clean(rel), weight, joint or W.combine_scalar())
    heap, log, n, size, pops, oldest = [], [], len(x), 0, 0, 0  # oldest: first fix of the window
    push, prev, version, pop, share, tail = c.push, c.prev, c.version, heapq.heappop, _share(pct), NONE
    held = 0  # fixes from oldest to the newest
    for i in range(n):
        c.append(i, tail)
        tail, size, held = i, size + 1, held + 1
        if held > window:
            oldest, held = c.next[oldest], held - 1
        if i < 2:
            continue
        push(heap, prev[i])
        if size > (capacity or max(2, (i + 1) * share // 1_000_000)):
            while True:
                _, j, v = pop(heap)
                pops += 1
                if version[j] == v and j >= oldest and prev[j] != GONE:
                    break
            a, b = c.drop(j)
            if j == oldest:
                oldest = b
            size, held = size - 1, held - 1
            if prev[oldest] != NONE and held < window:  # the window reaches back again
                oldest, held = prev[oldest], held + 1
                if oldest != a:
                    push(heap, oldest)
            log.append((j, i + 1))
            push(heap, a)
            push(heap, b)
        if len(heap) > 4 * window:
            heap = [e for e in heap if e[1] >= oldest and prev[e[1]] != GONE and version[e[1]] == e[2]]
            heapq.heapify(heap)
    return _walk(c, n), log, {"weights": c.evaluated, "pops": pops, "vetoes": 0, "crossing_tests": 0}


def _walk(c: _Trace, n: int) -> list[int]:
    out, i = [], 0 if n else NONE
    while i != NONE:
        out.append(i)
        i = c.next[i]
    return out


def crosses(ax, ay, bx, by, cx, cy, dx, dy) -> bool:
    """Proper crossing, or a collinear overlap of positive length; touching in one point does not count."""
    o1 = (bx - ax) * (cy - ay) - (by - ay) * (cx - ax)
    o2 = (bx - ax) * (dy - ay) - (by - ay) * (dx - ax)
    o3 = (dx - cx) * (ay - cy) - (dy - cy) * (ax - cx)
    o4 = (dx - cx) * (by - cy) - (dy - cy) * (bx - cx)
    if ((o1 > 0 > o2) or (o1 < 0 < o2)) and ((o3 > 0 > o4) or (o3 < 0 < o4)):
        return True
    if o1 == o2 == o3 == o4 == 0 and (ax, ay) != (bx, by) and (cx, cy) != (dx, dy):
        return max(min(ax, bx), min(cx, dx)) < min(max(ax, bx), max(cx, dx)) or max(min(ay, by), min(cy, dy)) < min(max(ay, by), max(cy, dy))
    return False


class SegmentGrid:
    """Live segments by the cells of their bounding boxes."""

    def __init__(self, x, y, cell: int):
        self.x, self.y, self.cells, self.end, cell = x, y, defaultdict(set), [NONE] * len(x), max(1, cell)
        self.u, self.v = [q // cell for q in x], [q // cell for q in y]
        self.tests = 0

    def _boxes(self, i, j):
        u0, u1, v0, v1 = self.u[i], self.u[j], self.v[i], self.v[j]
        if u0 == u1 and v0 == v1:
            return ((u0, v0),)
        if u0 > u1:
            u0, u1 = u1, u0
        if v0 > v1:
            v0, v1 = v1, v0
        return [(u, v) for u in range(u0, u1 + 1) for v in range(v0, v1 + 1)]

    def add(self, i, j):
        self.end[i] = j
        for b in self._boxes(i, j):
            self.cells[b].add(i)

    def remove(self, i):
        for b in self._boxes(i, self.end[i]):
            self.cells[b].discard(i)

    def hits(self, i, j, skip=()):
        """Starts of live segments that cross i-j."""
        x, y, end, seen, boxes = self.x, self.y, self.end, set(skip), self._boxes(i, j)
        ax, ay, bx, by, once = x[i], y[i], x[j], y[j], len(boxes) == 1
        dx, dy = bx - ax, by - ay
        for b in boxes:
            for s in self.cells.get(b, ()):
                if s in seen:
                    continue
                if not once:
                    seen.add(s)
                self.tests += 1
                cx, cy, e = x[s], y[s], end[s]
                ex, ey = x[e], y[e]
                o1, o2 = dx * (cy - ay) - dy * (cx - ax), dx * (ey - ay) - dy * (ex - ax)
                if o1 > 0 > o2 or o1 < 0 < o2:
                    fx, fy = ex - cx, ey - cy
                    o3, o4 = fx * (ay - cy) - fy * (ax - cx), fx * (by - cy) - fy * (bx - cx)
                    if o3 > 0 > o4 or o3 < 0 < o4:
                        yield s
                elif o1 == o2 == 0 and crosses(ax, ay, bx, by, cx, cy, ex, ey):
                    yield s


def cell_size(x, y) -> int:
    """About twice the mean leg."""
    if len(x) < 2:
        return 1
    return int(2 * sum(max(abs(x[i + 1] - x[i]), abs(y[i + 1] - y[i])) for i in range(len(x) - 1)) / (len(x) - 1)) + 1


#: Extent up to which products of coordinates fit 64 bits, and pairs of legs tested at once.
EXACT, PAIRS = 1 << 30, 300_000


def self_crossings(x, y) -> list[tuple[int, int]]:
    """Pairs (i, j), i + 1 < j, of legs i..i+1 and j..j+1 that cross: legs that share a grid cell are tested, many pairs
    at once; traces too wide for 64 bits go leg by leg through the segment grid.
    """
    if len(x) < 4:
        return []
    if max(max(x) - min(x), max(y) - min(y)) >= EXACT or not all(isinstance(v, int) for v in (*x, *y)):
        return _grid_crossings(x, y)
    c, px, py = cell_size(x, y), np.array(x, np.int64) - min(x), np.array(y, np.int64) - min(y)
    (u, nu), (v, nv) = ((np.minimum(q[:-1], q[1:]), abs(q[1:] // c - q[:-1] // c) + 1) for q in (px, py))
    leg, cu = spread(nu, u // c)
    row, cv = spread(nv[leg], (v // c)[leg])
    key, leg = cu[row] * (int(py.max()) // c + 1) + cv, leg[row]
    order = np.argsort(key, kind="stable")
    key, leg = key[order], leg[order]
    at = np.arange(len(key))
    width = np.searchsorted(key, key, "right") - at - 1  # pairs with the later legs of the cell
    lot = np.cumsum(width) // PAIRS
    cuts, found = np.r_[0, np.flatnonzero(np.diff(lot)) + 1, len(lot)], []
    for lo, hi in zip(cuts.tolist(), cuts[1:].tolist()):
        first, other = spread(width[lo:hi], at[lo:hi] + 1)
        i, j = leg[lo:hi][first], leg[other]
        ok = j > i + 1
        i, j = i[ok], j[ok]
        ax, ay, bx, by, cx, cy, dx, dy = px[i], py[i], px[i + 1], py[i + 1], px[j], py[j], px[j + 1], py[j + 1]
        ux, uy = bx - ax, by - ay
        o1, o2 = np.sign(ux * (cy - ay) - uy * (cx - ax)), np.sign(ux * (dy - ay) - uy * (dx - ax))
        ok = np.flatnonzero((o1 * o2 < 0) | ((o1 == 0) & (o2 == 0)))
        found += [(a, b) for a, b in zip(i[ok].tolist(), j[ok].tolist()) if crosses(x[a], y[a], x[a + 1], y[a + 1], x[b], y[b], x[b + 1], y[b + 1])]
    return sorted(set(found))


def _grid_crossings(x, y) -> list[tuple[int, int]]:
    grid, out = SegmentGrid(x, y, cell_size(x, y)), []
    for j in range(len(x) - 1):
        out += [(i, j) for i in grid.hits(j, j + 1, skip=(j - 1,))]
        grid.add(j, j + 1)
    return sorted(out)


def sweep_crossings(x, y) -> list[tuple[int, int]]:
    """The same pairs by a plane sweep: a vertical line passes all leg ends from left to right and keeps the legs that
    it meets in order of their lower ends; a leg that begins is tested against those whose heights overlap its own.
    """
    n = len(x) - 1
    lo, hi = [min(y[i], y[i + 1]) for i in range(n)], [max(y[i], y[i + 1]) for i in range(n)]
    events = sorted([(min(x[i], x[i + 1]), 0, i) for i in range(n)] + [(max(x[i], x[i + 1]), 1, i) for i in range(n)])
    tallest, live, out = 0, [], []  # tallest: greatest height among all legs met so far bounds the search below
    for _, ends, i in events:
        if ends:
            live.pop(bisect.bisect_left(live, (lo[i], i)))
            continue
        at = bisect.bisect_left(live, (lo[i] - tallest, -1))
        while at < len(live) and live[at][0] <= hi[i]:
            j = live[at][1]
            at += 1
            if hi[j] >= lo[i] and abs(i - j) > 1 and crosses(x[i], y[i], x[i + 1], y[i + 1], x[j], y[j], x[j + 1], y[j + 1]):
                out.append((min(i, j), max(i, j)))
        bisect.insort(live, (lo[i], i))
        tallest = max(tallest, hi[i] - lo[i])
    return sorted(out)


def global_(x, y, pct: float, weight: str = "norm_linear", rel=None, joint=None, topology: str = "strict"):
    """Whole trace: the least weight goes first.  topology 'strict' keeps every crossing and adds none; 'no_new': the
    segment that bridges a gap crosses nothing; 'no_more': it crosses only segments that one of the two legs it replaces
    crossed, so crossings vanish or live on but none is added; 'off' checks nothing.  A vetoed fix waits until a neighbour's removal gives it a new weight; with none left
    to try, the loop ends above the target.
    """
    c = _Trace(x, y, _clean(rel), weight, joint or W.combine_scalar())
    n = len(x)
    for i in range(n):
        c.append(i, i - 1)
    prev, nxt, version, pop, push = c.prev, c.next, c.version, heapq.heappop, c.push
    heap, log, pops, vetoes, size, target = [(c.weigh(i - 1, i, i + 1), i, 1) for i in range(1, n - 1)], [], 0, 0, n, keep_count(n, pct)
    c.evaluated = len(heap)
    version[1 : n - 1] = [1] * len(heap)
    heapq.heapify(heap)
    fixed: set[int] = set()
    grid = None
    if topology != "off":
        grid = SegmentGrid(x, y, cell_size(x, y) * 2)
        for i in range(n - 1):
            grid.add(i, i + 1)
        if topology == "strict":
            fixed = {f for i, j in self_crossings(x, y) for f in (i, i + 1, j, j + 1)}
    while size > target and heap:
        _, i, v = pop(heap)
        pops += 1
        a = prev[i]
        if a == GONE or version[i] != v:
            continue
        b = nxt[i]
        if i in fixed:
            vetoes += 1
            continue
        if grid is not None:
            met = grid.hits(a, b, skip=(a, i, b, prev[a]))
            if topology == "no_more":
                met = (s for s in met if not any(crosses(x[p], y[p], x[q], y[q], x[s], y[s], x[grid.end[s]], y[grid.end[s]]) for p, q in ((a, i), (i, b))))
            if next(met, None) is not None:
                vetoes += 1
                continue
            grid.remove(a)
            grid.remove(i)
            grid.add(a, b)
        c.drop(i)
        size -= 1
        log.append((i, n))
        push(heap, a)
        push(heap, b)
    return _walk(c, n), log, {"weights": c.evaluated, "pops": pops, "vetoes": vetoes, "crossing_tests": grid.tests if grid else 0}


def spatial(x, y, min_dist_m: float) -> list[int]:
    """A fix stays once it lies min_dist_m or further from the last one kept."""
    out = []
    least = min_dist_m * 1000.0
    for i in range(len(x)):
        if not out or (x[i] - x[out[-1]]) ** 2 + (y[i] - y[out[-1]]) ** 2 >= least * least:
            out.append(i)
    return out


def spatial_to_count(x, y, count: int) -> list[int]:
    """Spatial sampling with a threshold, found by bisection over whole millimetres, that keeps `count` fixes or more
    and would keep fewer one millimetre on (or exactly `count`).
    """
    lo, hi = 0, 2 * int(max(max(x) - min(x), max(y) - min(y), 1)) if len(x) else 1
    best = list(range(len(x)))
    while hi - lo > 1:
        mid = (lo + hi) // 2
        got = spatial(x, y, mid / 1000.0)
        if len(got) >= count:
            lo, best = mid, got
            if len(got) == count:
                break
        else:
            hi = mid
    return best
