"""Road network: candidate edges of a fix, bounded shortest routes, and a compact graph for kernels."""

from __future__ import annotations

import heapq
import itertools
import math

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tracekit.functions.geometry import distance_m, foot_point
from tracekit.operators.kernels import spread
from tracekit.sources.io import checkpointed

#: Edges up to which a network is sent whole to every task (about 60 bytes each).
BROADCAST_EDGES = 2_000_000
#: Vertices that a graph's memoised trees hold together (about 200 bytes each).
TREE_VERTICES = 2_000_000


def _cells(edges: DataFrame, radius_m: float, cell_m: int) -> DataFrame:
    """Every edge in every grid cell that a fix within radius_m of it can lie in."""
    size, r = cell_m * 1000, radius_m * 1000
    e = edges.select("edge_id", "v_from", "v_to", "len_m", *(F.col("shape")[i][f"{c}_mm"].alias(f"{p}{c}") for i, p in enumerate("ab") for c in "xy"))
    for c in "xy":
        e = e.withColumn(f"cell_{c}", F.explode(F.sequence(F.expr(f"cast(floor((least(a{c}, b{c}) - {r}) / {size}) as long)"), F.expr(f"cast(floor((greatest(a{c}, b{c}) + {r}) / {size}) as long)"))))
    return e


def candidates(fixes: DataFrame, edges: DataFrame, radius_m: float, cell_m: int = 250, small: bool | None = None) -> DataFrame:
    """(traj_id, seq, edge_id, offset_m, dist_m) of edges within radius_m: an equi-join on the grid cell, then the
    exact distance.  A fix has one cell, so no pair comes twice.  `small` (or a count of the edges) decides whether the
    network is broadcast; beyond, both sides are exchanged by cell.
    """
    e = _cells(edges, radius_m, cell_m)
    if small if small is not None else edges.count() <= BROADCAST_EDGES:
        e = F.broadcast(e)
    size = cell_m * 1000
    f = fixes.select("traj_id", "seq", "x_mm", "y_mm", *(F.expr(f"cast(floor({c}_mm / {size}) as long)").alias(f"cell_{c}") for c in "xy"))
    offset, dist = foot_point("x_mm", "y_mm", "ax", "ay", "bx", "by")
    return f.join(e, ["cell_x", "cell_y"]).select("traj_id", "seq", "edge_id", offset.alias("offset_m"), dist.alias("dist_m")).where(F.col("dist_m") <= radius_m)


def match_nearest(cand: DataFrame) -> DataFrame:
    """The nearest edge of each fix; ties go to the smallest edge id."""
    best = F.min(F.struct(F.round("dist_m", 6).alias("dist_m"), "edge_id", "offset_m"))
    return cand.groupBy("traj_id", "seq").agg(best.alias("b")).select("traj_id", "seq", "b.edge_id", "b.offset_m", "b.dist_m")


def bounded_routes(edges: DataFrame, cutoff_m: float, sources: DataFrame | None = None, max_rounds: int | None = None) -> DataFrame:
    """(src, dst, dist_mm, prev_edge) of all shortest routes up to cutoff_m, by joining a frontier with the edges.

    Lengths are rounded to whole millimetres, so any order of additions agrees.  The frontier's size is the only
    thing the driver sees; each round is checkpointed.  Ties keep the smallest last edge.  Rounds go on until the
    frontier is empty; going beyond max_rounds, if given, is an error.
    """
    net = edges.select("edge_id", "v_from", "v_to", F.round(F.col("len_m") * 1000).cast("long").alias("len_mm"))
    start = sources.select(F.col("v").alias("src")) if sources is not None else net.select(F.col("v_from").alias("src")).distinct()
    best = start.select("src", F.col("src").alias("dst"), F.lit(0).cast("long").alias("dist_mm"), F.lit(-1).cast("long").alias("prev_edge"))
    frontier, limit = best, int(cutoff_m * 1000)
    for done in itertools.count():
        if done == max_rounds:
            raise RuntimeError(f"routes up to {cutoff_m} m need more than {max_rounds} rounds")
        step = frontier.join(net, frontier.dst == net.v_from).select("src", F.col("v_to").alias("dst"), (F.col("dist_mm") + F.col("len_mm")).alias("dist_mm"), F.col("edge_id").alias("prev_edge")).where(f"dist_mm <= {limit}")
        both = best.withColumn("fresh", F.lit(0)).union(step.withColumn("fresh", F.lit(1)))
        merged = both.groupBy("src", "dst").agg(F.min(F.struct("dist_mm", "prev_edge", "fresh")).alias("m")).select("src", "dst", "m.dist_mm", "m.prev_edge", "m.fresh")
        merged = checkpointed(merged)
        best, frontier = merged.drop("fresh"), merged.where("fresh = 1").drop("fresh")
        if frontier.isEmpty():
            break
    return best


def corridors(points: DataFrame, edges: DataFrame, keys: list[str], near_m: float, detour: float, slack_m: float, tile_m: int = 1000) -> DataFrame:
    """(keys, edge_id, v_from, v_to, len_m): the part of the network that each trip can use, in place of the whole.

    points: (keys, seq, x_mm, y_mm); rows without coordinates are passed over.  A route between two successive points
    that is no longer than detour * straight + slack_m, and whose ends lie within near_m of them, has every vertex within
    near_m and half that length of one of them, as an edge is never shorter than its chord.  The tiles around both hold
    those vertices, and an edge belongs to the tile of its first vertex, so it comes once a trip.  Nothing is broadcast:
    tiles meet edges in an equi-join, whose hot tiles adaptive execution splits.
    """
    size = tile_m * 1000
    spot = F.when(F.col("x_mm").isNotNull() & F.col("y_mm").isNotNull(), F.struct("x_mm", "y_mm"))
    before = Window.partitionBy(*keys).orderBy("seq").rowsBetween(Window.unboundedPreceding, -1)
    rows = points.select(*keys, "seq", spot.alias("here")).withColumn("prev", F.last("here", ignorenulls=True).over(before)).where("here is not null")
    step = distance_m("prev.x_mm", "prev.y_mm", "here.x_mm", "here.y_mm")
    margin = F.ceil((F.coalesce((detour * step + slack_m) / 2, F.lit(0.0)) + near_m) * 1000)
    rows = rows.select(*keys, margin.alias("margin"), F.explode(F.array_compact(F.array("here", "prev"))).alias("at"))
    for c in "xy":
        low, high = (F.floor((F.col(f"at.{c}_mm") + sign * F.col("margin")) / size).cast("long") for sign in (-1, 1))
        rows = rows.withColumn(f"tile_{c}", F.explode(F.sequence(low, high)))
    tiles = rows.select(*keys, "tile_x", "tile_y").distinct()
    net = edges.select("edge_id", "v_from", "v_to", "len_m", *(F.floor(F.col("shape")[0][f"{c}_mm"] / size).cast("long").alias(f"tile_{c}") for c in "xy"))
    return tiles.join(net, ["tile_x", "tile_y"]).toDF(*(f"_{c}" for c in ("tile_x", "tile_y", *keys)), "edge_id", "v_from", "v_to", "len_m").select(*(F.col(f"_{k}").alias(k) for k in keys), "edge_id", "v_from", "v_to", "len_m")


class _Places:
    """Edge id -> place in the graph's arrays, by binary search."""

    def __init__(self, edge_id: np.ndarray):
        self.order = np.argsort(edge_id, kind="stable")
        self.ids = edge_id[self.order]

    def many(self, e: np.ndarray) -> np.ndarray:
        at = np.minimum(np.searchsorted(self.ids, e), len(self.ids) - 1)
        if (self.ids[at] != e).any():
            raise KeyError(e[self.ids[at] != e][0])
        return self.order[at]

    def __getitem__(self, e: int) -> int:
        at = int(np.searchsorted(self.ids, e))
        if at == len(self.ids) or self.ids[at] != e:
            raise KeyError(e)
        return int(self.order[at])


class _Cells:
    """Edges by the grid cells in which a fix within radius_m of them can lie; cells double while edges fill too many."""

    def __init__(self, ends, radius_m: float, cell_m: int = 100, most: int = 32):
        self.radius_m, self.size = radius_m, cell_m * 1000
        low, high = ([f(ends[i], ends[i + 2]) + sign * radius_m * 1000 for i in range(2)] for f, sign in ((np.minimum, -1), (np.maximum, 1)))
        while True:
            a, b = (np.floor(np.array(v) / self.size).astype(np.int64) for v in (low, high))
            n = b - a + 1
            if (n[0] * n[1]).sum() <= most * len(n[0]) or (n <= 2).all():
                break
            self.size *= 2
        self.least, self.most = a.min(1), b.max(1)
        self.high = int(self.most[1] - self.least[1]) + 1
        edge, cx = spread(n[0], a[0])
        row, cy = spread(n[1][edge], a[1][edge])
        key = (cx[row] - self.least[0]) * self.high + cy - self.least[1]
        order = np.argsort(key, kind="stable")
        self.edge, key = edge[row][order], key[order]
        self.key, self.start = np.unique(key, return_index=True)
        self.count = np.diff(np.r_[self.start, len(key)])

    def of(self, x, y):
        """(first entry, entries) of each point's cell."""
        cx, cy = (np.floor(c / self.size).astype(np.int64) for c in (x, y))
        key = (cx - self.least[0]) * self.high + cy - self.least[1]
        at = np.minimum(np.searchsorted(self.key, key), len(self.key) - 1)
        met = (self.key[at] == key) & (cy >= self.least[1]) & (cy <= self.most[1])
        return self.start[at], np.where(met, self.count[at], 0)


class _Marks:
    """Scratch arrays of one worker for route searches: a distance and a stamp for each source and vertex."""

    def __init__(self):
        self.dist, self.stamp = np.empty(0), np.empty(0, np.int32)

    def room(self, n: int):
        if len(self.dist) < n:
            self.dist, self.stamp = np.full(n, math.inf), np.zeros(n, np.int32)
        return self.dist, self.stamp


_MARKS = _Marks()
#: Entries of the scratch arrays (12 bytes each), or the vertices of the network where those are more.
MARKS = 4_000_000
#: Fixes and pairs of candidates handled at once.
POINTS, PAIRS = 20_000, 300_000


class Graph:
    """Edges as flat arrays ordered by their first vertex (72 bytes an edge, and 24 a vertex), with memoised,
    radius-bounded shortest-path trees.  ends: ax, ay, bx, by of the edges, needed for :meth:`candidates` only.
    """

    def __init__(self, edge_id, v_from, v_to, len_m, *ends):
        order = np.argsort(v_from, kind="stable")
        self.ends, self.cells = [np.asarray(c)[order] for c in ends], None
        self.edge_id, self.v_from, self.v_to, self.len_m = (np.asarray(a)[order] for a in (edge_id, v_from, v_to, len_m))
        self.of = _Places(np.asarray(self.edge_id))
        self.vertex, self.start = np.unique(self.v_from, return_index=True)
        self.start = np.r_[self.start, len(order)]
        self.near: dict[int, list] = {}
        self.trees: dict = {}
        self.settled = self.held = 0
        self.places = np.unique(np.r_[self.v_from, self.v_to])
        self.tail, self.head = (np.searchsorted(self.places, v) for v in (self.v_from, self.v_to))
        self.first = np.searchsorted(self.v_from, self.places)
        self.degree = np.searchsorted(self.v_from, self.places, "right") - self.first

    def candidates(self, x: np.ndarray, y: np.ndarray, radius_m: float):
        """(bounds, edge_id, offset_m, dist_m): all edges within radius_m of each point, nearest first; those of point i
        are bounds[i] to bounds[i + 1].  Values are those of :func:`candidates`, rounded to micrometres.
        """
        if not len(self.edge_id):
            return np.zeros(len(x) + 1, np.int64), np.empty(0, np.int64), np.empty(0), np.empty(0)
        if self.cells is None or self.cells.radius_m != radius_m:
            self.cells = _Cells(self.ends, radius_m)
        got = [self._near(x[i : i + POINTS], y[i : i + POINTS], radius_m) for i in range(0, len(x), POINTS)] or [self._near(x, y, radius_m)]
        n, edge, off, dist = (np.concatenate(c) for c in zip(*got))
        return np.r_[0, np.cumsum(n)], edge, off, dist

    def _near(self, x, y, radius_m):
        start, n = self.cells.of(x, y)
        point, at = spread(n, start)
        e = self.cells.edge[at]
        ax, ay, bx, by = (c[e].astype(np.float64) for c in self.ends)
        px, py = x[point].astype(np.float64), y[point].astype(np.float64)
        dx, dy = bx - ax, by - ay
        size = dx * dx + dy * dy
        share = np.clip(((px - ax) * dx + (py - ay) * dy) / np.where(size > 0, size, 1.0), 0.0, 1.0)
        ex, ey = px - (ax + share * dx), py - (ay + share * dy)
        dist = np.sqrt(ex * ex + ey * ey) / 1000.0
        ok = np.flatnonzero(dist <= radius_m)
        point, edge, dist, off = point[ok], self.edge_id[e[ok]], np.round(dist[ok], 6), np.round(share[ok] * np.sqrt(size[ok]) / 1000.0, 6)
        order = np.lexsort((edge, dist, point))
        return np.bincount(point, minlength=len(x)), edge[order], off[order], dist[order]

    def apart(self, source, target, of, radius) -> np.ndarray:
        """Lengths of the shortest routes from source[of] to target, both numbered as in places; infinite where longer
        than radius[of].  All sources are searched at once: each round relaxes the edges that leave what the last one
        improved, until nothing improves.  Rounded sums grow with their parts, so the lengths are those of one search a
        source.
        """
        out, n = np.full(len(target), math.inf), len(self.places)
        us, at = np.unique(source, return_inverse=True)
        reach = np.zeros(len(us))
        np.maximum.at(reach, at, radius)
        most = max(1, MARKS // n)
        dist, stamp = _MARKS.room(max(n, min(most, len(us)) * n))
        row = at[of]
        for lo in range(0, len(us), most):
            part = np.arange(len(us[lo : lo + most])) * n
            limit, front = reach[lo : lo + most], part + us[lo : lo + most]
            dist[front], touched = 0.0, [front]
            while len(front):
                s, v = np.divmod(front, n)
                k, e = spread(self.degree[v], self.first[v])
                far, key = dist[front][k] + self.len_m[e], (s * n)[k] + self.head[e]
                ok = (far <= limit[s][k]) & (far < dist[key])
                key, far = key[ok], far[ok]
                np.minimum.at(dist, key, far)
                key = key[dist[key] == far]
                stamp[key] = np.arange(len(key))
                front = key[stamp[key] == np.arange(len(key))]
                touched.append(front)
            here = slice(None) if len(us) <= most else np.flatnonzero((row >= lo) & (row < lo + most))
            out[here] = dist[(row[here] - lo) * n + target[here]]
            touched = np.concatenate(touched)
            dist[touched] = math.inf
            self.settled += len(touched)
        out[out > radius[of]] = math.inf
        return out

    def out(self, u: int) -> list:
        """(vertex, length, edge) of the edges that leave u; remembered for vertices that searches have met."""
        got = self.near.get(u)
        if got is None:
            k = int(np.searchsorted(self.vertex, u))
            a, b = (int(self.start[k]), int(self.start[k + 1])) if k < len(self.vertex) and self.vertex[k] == u else (0, 0)
            got = list(zip(self.v_to[a:b].tolist(), self.len_m[a:b].tolist(), self.edge_id[a:b].tolist()))
            if len(self.near) >= TREE_VERTICES:
                self.near.clear()
            self.near[u] = got
        return got

    @staticmethod
    def columns(edges: DataFrame, ends: bool = False) -> tuple:
        """The columns of a frame whose size is checked; ends: with the coordinates of both ends."""
        n = edges.count()
        if n > BROADCAST_EDGES:
            raise ValueError(f"{n} edges: use corridors, or join bounded_routes")
        shape = [F.col("shape")[i][f"{c}_mm"].alias(f"{p}{c}") for i, p in enumerate("ab") for c in "xy"] if ends else []
        return tuple(c.to_numpy() for c in edges.select("edge_id", "v_from", "v_to", "len_m", *shape).toArrow().columns)

    @classmethod
    def collect(cls, edges: DataFrame) -> Graph:
        return cls(*cls.columns(edges))

    @classmethod
    def of_table(cls, t) -> Graph:
        return cls(*(t[c].to_numpy() for c in ("edge_id", "v_from", "v_to", "len_m")))

    def tree(self, source: int, radius: float):
        """{vertex: (distance, edge it is reached by)} up to radius."""
        have = self.trees.get(source)
        if have and have[0] >= radius:
            return have[1]
        best, done, heap, whole = {source: (0.0, -1)}, {}, [(0.0, source)], True
        while heap:
            d, u = heapq.heappop(heap)
            if u in done:
                continue
            done[u] = best[u]
            for v, w, e in self.out(u):
                nd = d + w
                if nd > radius:
                    whole = whole and v in done
                elif v not in best or nd < best[v][0]:
                    best[v] = (nd, e)
                    heapq.heappush(heap, (nd, v))
        self.settled += len(done)
        self.held += len(done) - (len(have[1]) if have else 0)
        if self.held > TREE_VERTICES:
            self.trees.clear()
            self.held = len(done)
        self.trees[source] = (math.inf if whole else radius, done)  # whole: no edge led beyond the radius
        return done

    def exhausted(self, source: int) -> bool:
        """Whether the tree grown last from source holds all that can be reached."""
        return self.trees[source][0] == math.inf

    def distance(self, u: int, v: int, radius: float) -> float:
        return float(self.distances([u], [v], radius)[0, 0])

    def distances(self, us: list[int], vs: list[int], radius: float) -> np.ndarray:
        """us x vs; infinite beyond radius, however far a memoised tree goes.  Trees grow by steps of a half."""
        wide = 500.0 * 1.5 ** math.ceil(math.log(max(radius / 500.0, 1.0), 1.5))
        none = (math.inf,)
        d = np.array([[t.get(v, none)[0] for v in vs] for t in (self.tree(u, max(radius, wide)) for u in us)])
        d[d > radius] = math.inf
        return d

    def route(self, u: int, v: int, radius: float) -> list[int] | None:
        """Edges from u to v."""
        tree, out = self.tree(u, radius), []
        if v not in tree or tree[v][0] > radius:
            return None
        while v != u:
            e = tree[v][1]
            out.append(e)
            v = int(self.v_from[self.of[e]])
        return out[::-1]
