"""Hidden-Markov map matching, path inference and connectivity.

Emission: -(d / sigma_z)^2 / 2.  Transition: -|route - straight| / beta.  The best edge chain of a trip is found over
all its fixes and, for each, all edges within radius_m; where no move is feasible the chain breaks and restarts.

A network of up to network.BROADCAST_EDGES edges is sent whole to every task.  Beyond, candidates come from an exchange
by cell and each trip's kernel gets its own corridor of edges; `whole` forces either way.  Both give the same matches and
paths: gaps whose shortest route may leave the corridor are filled in a second pass, each inside a corridor of its own.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import Broadcast
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tracekit.functions.geometry import col, distance_m
from tracekit.operators import network
from tracekit.operators.kernels import spread
from tracekit.operators.network import Graph
from tracekit.sources.io import checkpointed


@dataclass(frozen=True)
class HmmParams:
    sigma_z: float = 20.0
    beta: float = 10.0
    radius_m: float = 110.0
    detour: float = 2.0
    slack_m: float = 300.0

    @classmethod
    def for_noise(cls, sigma_m: float) -> HmmParams:
        return cls(sigma_z=max(float(sigma_m), 5.0), radius_m=3 * sigma_m + 50.0)


def emission(dist_m, sigma_z: float) -> Column:
    """Log score of a fix that lies dist_m off its edge."""
    return -0.5 * F.pow(col(dist_m) / F.lit(float(sigma_z)), F.lit(2.0))


def transition(route_m, straight_m, beta: float) -> Column:
    """Log score of a move by its route's length against the straight line's."""
    return -F.abs(col(route_m) - col(straight_m)) / F.lit(float(beta))


def moves(matched: DataFrame, fixes: DataFrame, edges: DataFrame, routes: DataFrame, p: HmmParams) -> DataFrame:
    """(traj_id, seq, emission, route_m, transition) of a matched sequence (traj_id, seq, edge_id, offset_m, dist_m).

    Routes between successive edges come from a table of :func:`tracekit.operators.network.bounded_routes`, joined on
    their end vertices; route_m and transition are null for a trip's first fix and where the table has no route.
    """
    w = Window.partitionBy("traj_id").orderBy("seq")
    rows = matched.select("traj_id", "seq", "edge_id", "offset_m", "dist_m").join(fixes.select("traj_id", "seq", "x_mm", "y_mm"), ["traj_id", "seq"])
    rows = rows.join(edges.select("edge_id", "v_from", "v_to", "len_m"), "edge_id")
    before = {c: F.lag(c).over(w).alias(f"_{c}") for c in ("edge_id", "offset_m", "len_m", "v_to", "x_mm", "y_mm")}
    rows = rows.select("traj_id", "seq", "edge_id", "offset_m", "dist_m", "v_from", "x_mm", "y_mm", *before.values())
    table = routes.select(F.col("src").alias("_v_to"), F.col("dst").alias("v_from"), (F.col("dist_mm") / 1000.0).alias("_apart"))
    rows = rows.join(table, ["_v_to", "v_from"], "left")
    along = F.col("offset_m") - F.col("_offset_m")
    route = F.when((F.col("edge_id") == F.col("_edge_id")) & (along >= 0), along).otherwise(F.col("_len_m") - F.col("_offset_m") + F.col("_apart") + F.col("offset_m"))
    return rows.select("traj_id", "seq", emission("dist_m", p.sigma_z).alias("emission"), route.alias("route_m"), transition(route, distance_m("_x_mm", "_y_mm", "x_mm", "y_mm"), p.beta).alias("transition"))


def best_chain(points, bounds, edge, off, dist, graph: Graph, p: HmmParams):
    """The best chain over flat candidate arrays; those of point i are bounds[i] to bounds[i + 1].

    Returns (row of the chosen candidate or -1 per point, moves tried).  Every candidate takes part.  Scores of moves do
    not depend on the chain, so they are computed for many points at once; only the best sums go point by point.
    """
    chosen, moves = [-1] * len(points), 0
    bounds = np.asarray(bounds, np.int64)
    count = np.diff(bounds)
    live = np.flatnonzero(count)
    if not len(live):
        return chosen, moves
    emit = -0.5 * (dist / p.sigma_z) ** 2
    layer: list[tuple] = []  # (point, best predecessor of each candidate)
    lots = np.arange(count.max())

    def finish():
        if layer:
            first = bounds[layer[-1][0]]
            k = int(np.lexsort((edge[first : first + len(score)], -score))[0])
            for i, back in reversed(layer):
                chosen[i] = int(bounds[i]) + k
                k = int(back[k])

    def restart(i):
        return emit[bounds[i] : bounds[i + 1]], [(i, np.full(count[i], -1))]

    score, layer = restart(int(live[0]))
    for here, costs, start in _move_costs(points, bounds, live, edge, off, graph, p):
        for i, at in zip(here.tolist(), start.tolist()):
            n = len(score)
            s = score - costs[at : at + n * count[i]].reshape(-1, n)
            moves += s.size
            back = s.argmax(1)
            best = s[lots[: len(back)], back]
            if best.max() > -math.inf:
                score = best + emit[bounds[i] : bounds[i + 1]]
                layer.append((i, back))
            else:
                finish()
                score, layer = restart(i)
    finish()
    return chosen, moves


def _move_costs(points, bounds, live, edge, off, graph: Graph, p: HmmParams):
    """(points, costs, start) in lots of about network.PAIRS pairs: the costs of moving from every candidate of the point
    before to every candidate of a point lie from its start on, one row a candidate of the latter; infinite where no
    route is short enough.
    """
    at, n = graph.of.many(edge), len(graph.places)
    rest, count = graph.len_m[at] - off, np.diff(bounds)
    of_point = np.repeat(np.arange(len(count)), count)
    # Vertices of each point, every one once: routes lead from the ends of edges to the starts of others.
    (to, to_at), (frm, frm_at) = (np.unique(of_point * n + v[at], return_inverse=True) for v in (graph.head, graph.tail))
    to_first, frm_first = (np.searchsorted(v, np.arange(len(count) + 1) * n) for v in (to, frm))
    straight = np.array([math.hypot(points[j][0] - points[i][0], points[j][1] - points[i][1]) / 1000.0 for i, j in zip(live.tolist(), live[1:].tolist())])
    bound = p.detour * straight + p.slack_m
    lot = np.cumsum(count[live[:-1]] * count[live[1:]]) // network.PAIRS
    cuts = np.r_[0, np.flatnonzero(np.diff(lot)) + 1, len(lot)]
    for k, stop in zip(cuts.tolist(), cuts[1:].tolist()):
        if k == stop:
            continue
        prev, here = live[k:stop], live[k + 1 : stop + 1]
        f0, f1, t0, t1 = frm_first[here[0]], frm_first[here[-1] + 1], to_first[prev[0]], to_first[prev[-1] + 1]
        step = np.repeat(np.arange(stop - k), np.diff(frm_first)[here])
        width = np.diff(to_first)[prev][step]
        row, col = spread(width, to_first[prev][step] - t0)
        radius = np.repeat(bound[k:stop], np.diff(to_first)[prev])
        apart = graph.apart(to[t0:t1] % n, (frm[f0:f1] % n)[row], col, radius)
        row_first = np.cumsum(width) - width - to_first[prev][step]

        lo, hi = bounds[here[0]], bounds[here[-1] + 1]
        step = np.repeat(np.arange(stop - k), count[here])
        width = count[prev][step]
        row, col = spread(width, bounds[prev][step])
        off_here = off[lo:hi][row]
        route = rest[col] + apart[row_first[frm_at[lo:hi] - f0][row] + to_at[col]] + off_here
        along = off_here - off[col]
        route = np.where((edge[lo:hi][row] == edge[col]) & (along >= 0), along, route)
        costs = np.abs(route - straight[k:stop][step][row]) / p.beta
        size = count[prev] * count[here]
        yield here, costs, np.cumsum(size) - size


def viterbi(points, options, graph: Graph, p: HmmParams):
    """points: (x_mm, y_mm); options[i]: (edge_id, offset_m, dist_m).  Returns (chosen option or None per point, moves tried)."""
    flat = [o for row in options for o in row]
    columns = (np.array([o[c] for o in flat], kind) for c, kind in enumerate((np.int64, np.float64, np.float64)))
    chosen, moves = best_chain(points, np.cumsum([0, *map(len, options)]), *columns, graph, p)
    return [flat[k] if k >= 0 else None for k in chosen], moves


#: Longest route that the first corridors of gaps look for; what stays open gets corridors four times as wide.
ROUTE_M = 16_000.0


def connect(edges: list[int], graph: Graph, radius: float = math.inf) -> list[int]:
    """Consecutive repeats out, gaps filled by shortest routes (radius doubled as needed); only a gap that no route
    within radius bridges stays.
    """
    path: list[int] = []
    at = graph.of.many(np.asarray(edges, np.int64)) if edges else np.empty(0, np.int64)
    end = None
    for e, v, after in zip(edges, graph.v_from[at].tolist(), graph.v_to[at].tolist()):
        if path and path[-1] == e:
            continue
        u, end = end, after
        if path:
            if u != v:
                r = min(500.0, radius)
                while (way := graph.route(u, v, r)) is None and r < radius:
                    r = radius if graph.exhausted(u) else min(2 * r, radius)
                path += way or []
        path.append(e)
    return path


_PARTS = "traj_id long, pos int, edge_id long, next_edge long"


def _parts(table: pa.Table, steps, graph: Graph, detour: float, slack_m: float) -> pa.Table:
    """The path of steps (edge_id, x_mm, y_mm) in _PARTS, filled where the corridor is sure to hold the shortest route;
    next_edge stands where it is not.
    """
    out: list[list] = []
    last = None
    for e, x, y in steps:
        if last and last[0] != e:
            u, v = int(graph.v_to[graph.of[last[0]]]), int(graph.v_from[graph.of[e]])
            bound = detour * math.hypot(x - last[1], y - last[2]) / 1000.0 + slack_m
            way = [] if u == v else graph.route(u, v, bound) if graph.distance(u, v, bound) < math.inf else None
            if way is not None:
                out += [[w, None] for w in way]
            else:
                out[-1][1] = e
        if not last or last[0] != e:
            out.append([e, None])
        last = (e, x, y)
    n = len(out)
    return _key_table(table, n, {"pos": (range(n), pa.int32()), "edge_id": ([o[0] for o in out], pa.int64()), "next_edge": ([o[1] for o in out], pa.int64())})


def _filled(parts: DataFrame, edges: DataFrame) -> DataFrame:
    """Second pass: every open gap is filled as with the whole network, in a corridor that holds all routes up to a
    length.  Gaps without such a route go round again with four times the length, until the corridor is as wide as the
    network.  A corridor must fit a task.
    """
    parts = checkpointed(parts)
    end = lambda i, name: edges.select(F.col("edge_id").alias(name), *(F.col("shape")[i][c].alias(c) for c in ("x_mm", "y_mm")))
    extent = edges.agg(*(F.max(F.col("shape")[0][c]) - F.min(F.col("shape")[0][c]) for c in ("x_mm", "y_mm"))).first()
    width, longest, rows = ROUTE_M, _longest(edges), parts.select("traj_id", "pos", F.lit(0).alias("nth"), "edge_id")
    gaps = parts.where("next_edge is not null").select("traj_id", "pos", "edge_id", "next_edge")
    while not gaps.isEmpty():
        last = width / 2 * 1000 >= max(v or 0 for v in extent)
        spots = [gaps.join(end(i, c), c).select("traj_id", "pos", F.lit(seq).alias("seq"), "x_mm", "y_mm") for seq, (i, c) in enumerate(((1, "edge_id"), (0, "next_edge")))]
        near = network.corridors(spots[0].union(spots[1]), edges, ["traj_id", "pos"], longest, 0.0, width)

        most = math.inf if last else width

        def work(left: pa.Table, right: pa.Table) -> pa.Table:
            g, (a, b) = Graph.of_table(right), (left[c][0].as_py() for c in ("edge_id", "next_edge"))
            way = connect([a, b], g, most)[1:-1]
            met = way or int(g.v_to[g.of[a]]) == int(g.v_from[g.of[b]])
            nth, found = (range(1, len(way) + 1), way) if met or last else ((-1,), (None,))
            return _key_table(left, len(nth), {"nth": (nth, pa.int32()), "edge_id": (found, pa.int64())}, ("traj_id", "pos"))

        ways = checkpointed(gaps.groupBy("traj_id", "pos").cogroup(near.groupBy("traj_id", "pos")).applyInArrow(work, "traj_id long, pos int, nth int, edge_id long"))
        rows = rows.union(ways.where("nth > 0"))
        gaps = gaps.join(ways.where("nth < 0").select("traj_id", "pos"), ["traj_id", "pos"], "left_semi")
        width *= 4
    return rows.select("traj_id", (F.row_number().over(Window.partitionBy("traj_id").orderBy("pos", "nth")) - 1).cast("int").alias("pos"), "edge_id")


def _grouped(fixes: DataFrame, cand: DataFrame, keys):
    """Each trip's fixes with all their candidates, packed before the exchange by trip."""
    keys = list(keys)
    option = F.struct(F.round("dist_m", 6).alias("dist_m"), "edge_id", F.round("offset_m", 6).alias("offset_m"))
    near = cand.groupBy(*keys, "seq").agg(F.array_sort(F.collect_list(option)).alias("options"))
    return fixes.select(*keys, "seq", "x_mm", "y_mm").join(near, [*keys, "seq"], "left")


def _fits(edges: DataFrame, whole: bool | None) -> bool:
    return edges.count() <= network.BROADCAST_EDGES if whole is None else whole


def _longest(edges: DataFrame) -> float:
    return edges.agg(F.max("len_m")).first()[0] or 0.0


def _kernel(fixes: DataFrame, edges: DataFrame, p: HmmParams, keys, ddl: str, make, whole=None) -> DataFrame:
    keys, held = list(keys), hold(edges, whole)

    def work(table: pa.Table, g: Graph, points, bounds, edge, off, dist) -> pa.Table:
        before = g.settled
        chosen, moves = best_chain(points, bounds, edge, off, dist, g, p)
        picked = [(int(edge[k]), float(off[k]), float(dist[k])) if k >= 0 else None for k in chosen]
        return make(table, picked, g, len(edge), moves, g.settled - before)

    if held is not None:

        def inside(table: pa.Table) -> pa.Table:
            """Candidates come from the worker's own network, so none is exchanged."""
            table, g = table.sort_by("seq"), _shared(held)
            placed = pc.and_(pc.is_valid(table["x_mm"]), pc.is_valid(table["y_mm"])).to_numpy()
            x, y = (pc.fill_null(table[c], 0).to_numpy() for c in ("x_mm", "y_mm"))
            bounds, *near = g.candidates(x[placed], y[placed], p.radius_m)
            n = np.zeros(len(placed), np.int64)
            n[placed] = np.diff(bounds)
            return work(table, g, list(zip(x.tolist(), y.tolist())), np.r_[0, np.cumsum(n)], *near)

        return fixes.select(*keys, "seq", "x_mm", "y_mm").groupBy(*keys).applyInArrow(inside, ddl)
    rows = _grouped(fixes, network.candidates(fixes, edges, p.radius_m, small=False), keys)
    placed = (F.when(F.col("options").isNotNull(), F.col(c)).alias(c) for c in ("x_mm", "y_mm"))
    near = network.corridors(rows.select(*keys, "seq", *placed), edges, keys, p.radius_m + _longest(edges), p.detour, p.slack_m)

    def met(table: pa.Table, right: pa.Table) -> pa.Table:
        table = table.sort_by("seq")
        options = table["options"].combine_chunks()
        flat = options.flatten()
        bounds = np.r_[0, np.cumsum(pc.fill_null(pc.list_value_length(options), 0).to_numpy(zero_copy_only=False))]
        points = list(zip(table["x_mm"].to_pylist(), table["y_mm"].to_pylist()))
        return work(table, Graph.of_table(right), points, bounds, *(flat.field(c).to_numpy(zero_copy_only=False) for c in ("edge_id", "offset_m", "dist_m")))

    return rows.groupBy(*keys).cogroup(near.groupBy(*keys)).applyInArrow(met, ddl)


def hold(edges: DataFrame, whole=None):
    """The network for every task, or None where corridors take its place.  Several matchings of one network may share it:
    what this returns may be given as their `whole`.
    """
    if isinstance(whole, Broadcast):
        return whole
    return _held(edges, True) if _fits(edges, whole) else None


def _held(edges: DataFrame, ends: bool = False):
    """The network's columns, its size checked, for every task."""
    return edges.sparkSession.sparkContext.broadcast(Graph.columns(edges, ends))


_GRAPHS: dict = {}


def _shared(held) -> Graph:
    """One graph of each network per Python worker, of the last three."""
    key = getattr(held, "_path", None) or id(held)
    if key not in _GRAPHS:
        if len(_GRAPHS) >= 3:
            _GRAPHS.clear()
        _GRAPHS[key] = Graph(*held.value)
    return _GRAPHS[key]


def _key_table(table: pa.Table, n: int, columns: dict, keys=("traj_id",)) -> pa.Table:
    out = table.select(list(keys)).slice(0, 1).take(pa.array([0] * n, pa.int64()))
    for name, (values, kind) in columns.items():
        out = out.append_column(name, pa.array(values, kind))
    return out


def match_hmm(fixes: DataFrame, edges: DataFrame, p: HmmParams = HmmParams(), whole: bool | Broadcast | None = None) -> DataFrame:
    """(traj_id, seq, edge_id, offset_m, dist_m): one edge per fix that has a candidate."""

    def make(table, chosen, g, near, moves, settled):
        seq = table["seq"].to_pylist()
        got = [(s, *o) for s, o in zip(seq, chosen) if o]
        s, e, off, d = zip(*got) if got else ((), (), (), ())
        return _key_table(table, len(got), {"seq": (s, pa.int64()), "edge_id": (e, pa.int64()), "offset_m": (off, pa.float64()), "dist_m": (d, pa.float64())})

    return _kernel(fixes, edges, p, ["traj_id"], "traj_id long, seq long, edge_id long, offset_m double, dist_m double", make, whole)


def recover(fixes: DataFrame, edges: DataFrame, p: HmmParams = HmmParams(), whole: bool | Broadcast | None = None) -> DataFrame:
    """(traj_id, pos, edge_id): matching, de-duplication and gap filling in one kernel per trip."""

    def make(table, chosen, g, near, moves, settled):
        path = connect([o[0] for o in chosen if o], g)
        return _key_table(table, len(path), {"pos": (range(len(path)), pa.int32()), "edge_id": (path, pa.int64())})

    def part(table, chosen, g, near, moves, settled):
        spots = zip(chosen, table["x_mm"].to_pylist(), table["y_mm"].to_pylist())
        return _parts(table, [(o[0], x, y) for o, x, y in spots if o], g, p.detour, p.slack_m)

    if (held := hold(edges, whole)) is not None:
        return _kernel(fixes, edges, p, ["traj_id"], "traj_id long, pos int, edge_id long", make, held)
    return _filled(_kernel(fixes, edges, p, ["traj_id"], _PARTS, part, False), edges)


def match_cost(fixes: DataFrame, edges: DataFrame, p: HmmParams = HmmParams(), whole: bool | Broadcast | None = None) -> DataFrame:
    """(traj_id, fixes, candidates, moves, settled): deterministic work of matching; settled counts the
    labels that route searches gave to vertices.
    """

    def make(table, chosen, g, near, moves, settled):
        return _key_table(table, 1, {"fixes": ([table.num_rows], pa.int64()), "candidates": ([near], pa.int64()), "moves": ([moves], pa.int64()), "settled": ([settled], pa.int64())})

    return _kernel(fixes, edges, p, ["traj_id"], "traj_id long, fixes long, candidates long, moves long, settled long", make, whole)


def dedupe_edges(matched: DataFrame) -> DataFrame:
    """Matched rows without consecutive repeats of an edge, renumbered."""
    w = Window.partitionBy("traj_id").orderBy("seq")
    rows = matched.withColumn("_prev", F.lag("edge_id").over(w)).where("_prev is null or _prev <> edge_id")
    return rows.select("traj_id", (F.row_number().over(w) - 1).cast("int").alias("pos"), "edge_id")


def infer_path(deduped: DataFrame, edges: DataFrame, whole: bool | None = None, detour: float = 2.0, slack_m: float = 300.0) -> DataFrame:
    """(traj_id, pos, edge_id) with gaps filled, from any edge sequence.

    With corridors, gaps whose route is longer than detour * straight + slack_m, straight being the distance of both
    edges' first ends, take the second pass.
    """

    def work(table: pa.Table, g: Graph) -> pa.Table:
        path = connect(table.sort_by("pos")["edge_id"].to_pylist(), g)
        return _key_table(table, len(path), {"pos": (range(len(path)), pa.int32()), "edge_id": (path, pa.int64())})

    ddl = "traj_id long, pos int, edge_id long"
    rows = deduped.select("traj_id", "pos", "edge_id")
    if _fits(edges, whole):
        held = _held(edges)
        return rows.groupBy("traj_id").applyInArrow(lambda table: work(table, _shared(held)), ddl)
    ends = edges.select("edge_id", *(F.col("shape")[0][c].alias(c) for c in ("x_mm", "y_mm")))
    points = rows.join(ends, "edge_id").select("traj_id", F.col("pos").alias("seq"), "edge_id", "x_mm", "y_mm")
    near = network.corridors(points, edges, ["traj_id"], _longest(edges), detour, slack_m)

    def part(left: pa.Table, right: pa.Table) -> pa.Table:
        left = left.sort_by("seq")
        return _parts(left, list(zip(*(left[c].to_pylist() for c in ("edge_id", "x_mm", "y_mm")))), Graph.of_table(right), detour, slack_m)

    return _filled(points.groupBy("traj_id").cogroup(near.groupBy("traj_id")).applyInArrow(part, _PARTS), edges)


def broken_links(path: DataFrame, edges: DataFrame) -> DataFrame:
    """Consecutive edges of a path that do not share a vertex; empty for a connected path."""
    w = Window.partitionBy("traj_id").orderBy("pos")
    ends = path.join(edges.select("edge_id", "v_from", "v_to"), "edge_id")
    return ends.select("traj_id", "pos", "edge_id", "v_to", F.lead("v_from").over(w).alias("next_from")).where("next_from is not null and next_from <> v_to")
