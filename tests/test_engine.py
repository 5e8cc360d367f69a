import itertools
import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from tests.compare import compare
from tracekit import registry, sqlapi
from tracekit.functions import weights as W
from tracekit.functions.geometry import haversine_m, path_wkt, to_local_xy
from tracekit.operators import kernels as K
from tracekit.operators import matching, metrics, network, relational, reliability, thin, trips
from tracekit.plans import experiments as X
from tracekit.sources import fixtures as S
from tracekit.sources import io
from tracekit.streaming import online, windows

QUICK = [n for n in registry.ORACLE_SQL if not n.startswith(("w_", "reliability_"))]


@pytest.mark.parametrize("name", [*QUICK, "w_angular", "reliability_k4"])
def test_query_equals_sql(spark, sf_dir, name):
    assert ": equal" in compare(spark, name, sf_dir)


def test_worked_reliability(spark):
    line = spark.createDataFrame([(0, i, float(i), p * 1000, 0) for i, p in enumerate((0, 1, 2, 5, 8, 9, 10))], "traj_id long, seq int, t_s double, x_mm long, y_mm long")
    r = {x.seq: x for x in reliability.reliability(line).collect()}
    assert [round(r[i].density, 4) for i in range(1, 6)] == [0.5, 0.3333, 0.2857, 0.3333, 0.5]
    assert [r[i].speed for i in range(1, 6)] == [1, 1, 3, 3, 1] and r[0].speed is None
    assert (round(r[3].w_density, 3), round(r[3].w_speed, 3)) == (7.636, 0.667)


@pytest.mark.parametrize("name", ["fig3_trace", "fig4_trace", "rel_worked_example"])
def test_examples_read_the_given_tables(spark, sf_dir, name):
    df = registry.QUERIES[name](spark, sf_dir)
    assert {f.rsplit("/", 1)[-1] for f in df.inputFiles()} == {"events.parquet", "part.parquet"}
    assert df.select("traj_id").distinct().count() == S.legs(spark, sf_dir).select("traj_id").distinct().count()


def test_broken_links_do_not_depend_on_row_order(spark, sf_dir, monkeypatch):
    from tracekit.plans import queries

    perturbed, broken = queries._perturbed, queries.QUERIES["broken_links"]
    want = sorted(map(tuple, broken(spark, sf_dir).collect()))
    monkeypatch.setattr(queries, "_perturbed", lambda s, d: perturbed(s, d).orderBy(F.desc("edge_id")).coalesce(1))
    assert sorted(map(tuple, broken(spark, sf_dir).collect())) == want


def test_degenerate_traces(spark):
    rows = [(1, 0, 0.0, 0, 0), (2, 0, 0.0, 5, 5), (2, 1, 0.0, 5, 5), *((3, i, 0.0, 7, 7) for i in range(20)), (4, 0, 0.0, None, 1), *((5, i, float(i), i * 1000, 0) for i in range(30))]
    df = spark.createDataFrame(rows, "traj_id long, seq long, t_s double, x_mm long, y_mm long")
    rel = reliability.reliability(df)
    for out in (thin.thin_incremental(rel, 90, rel="w_rel"), thin.thin_sliding(rel, 90, rel="w_rel"), thin.thin_global(rel, 90, rel="w_rel"), thin.spatial_sample(df, 2), thin.spatial_sample_to_ratio(df, 90)):
        n = {r.traj_id: r["count"] for r in out.groupBy("traj_id").count().collect()}
        assert n[1] == 1 and set(n) <= {1, 2, 3, 5}
    assert thin.thin_global(df.limit(0), 90).count() == 0
    assert {r.trip_id for r in trips.split_trips(df.where("traj_id = 5 and (seq < 10 or seq > 20)"), 5).collect()} == {0, 1}
    assert trips.cap_trips(df.where("traj_id = 5"), 7).agg(F.max("part_id")).first()[0] == 4
    assert trips.advise_ratio(trips.profile(df)).count() == 5
    assert trips.resample_first(df.where("traj_id = 5"), 10).count() == 3


def test_matching_exchanges_no_candidates(spark, sf_dir):
    """With the network in every task, fixes go straight from their exchange by trip into the kernel."""
    fixes = S.by_trip(spark.read.parquet(f"{sf_dir}/lineitem.parquet").selectExpr("l_suppkey traj_id", "l_orderkey seq", "l_partkey x_mm", "l_partkey y_mm"))
    plan = matching.recover(fixes, S.edges(spark, sf_dir))._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1 and "Join" not in plan and "Aggregate" not in plan


def test_kernel_candidates_and_routes_equal_joins_and_trees(spark, sf_dir):
    fixes, edges = trips.resample(S.noisy(spark, sf_dir), 20), S.edges(spark, sf_dir)
    want = network.candidates(fixes, edges, 110).groupBy("traj_id", "seq").agg(F.array_sort(F.collect_list(F.struct(F.round("dist_m", 6), "edge_id", F.round("offset_m", 6)))).alias("o")).collect()
    want = {(r.traj_id, r.seq): [tuple(o) for o in r.o] for r in want}
    g, rows = network.Graph(*network.Graph.columns(edges, True)), fixes.collect()
    bounds, edge, off, dist = g.candidates(np.array([r.x_mm for r in rows]), np.array([r.y_mm for r in rows]), 110)
    flat = list(zip(dist.tolist(), edge.tolist(), off.tolist()))
    assert {(r.traj_id, r.seq): flat[a:b] for r, a, b in zip(rows, bounds, bounds[1:]) if b > a} == want
    r = random.Random(2)
    us, vs = ([r.randrange(2000) for _ in range(300)] for _ in range(2))
    radius = np.array([r.uniform(100, 2500) for _ in us])
    got = g.apart(np.searchsorted(g.places, us), np.searchsorted(g.places, vs), np.arange(300), radius)
    assert got.tolist() == [g.distance(u, v, m) for u, v, m in zip(us, vs, radius)] and 10 < np.isfinite(got).sum() < 290


def test_any_partitioning_gives_the_same(spark, sf_dir):
    got = []
    for n in (1, 7):
        df = reliability.reliability(S.noisy(spark, sf_dir).repartition(n))
        got.append(sorted(map(tuple, thin.thin_global(df, 90, rel="w_rel", topology="no_new").collect())))
    assert got[0] == got[1] and len(got[0]) > 0


def test_crossing_algorithms_agree(spark, sf_dir):
    df = S.noisy(spark, sf_dir).where("seq < 120")
    a, b, c = (sorted(map(tuple, thin.self_intersections(df, algo).collect())) for algo in ("grid", "cells", "naive"))
    assert a == b == c and a


def test_viterbi_equals_enumeration():
    r = random.Random(1)
    edges = [(i, a, b) for i, (a, b) in enumerate([(0, 1), (1, 0), (1, 2), (2, 1), (0, 3), (3, 0), (3, 2), (2, 3)])]
    g = network.Graph(*zip(*[(e, a, b, 100.0) for e, a, b in edges]))
    p = matching.HmmParams(sigma_z=10, beta=10, slack_m=1000)
    for _ in range(25):
        points = [(r.randint(0, 200_000), r.randint(0, 200_000)) for _ in range(5)]
        options = [[(e, r.uniform(0, 100), r.uniform(0, 60)) for e in r.sample(range(8), 3)] for _ in points]

        def total(pick):
            s = 0.0
            for i, k in enumerate(pick):
                e, off, d = options[i][k]
                s += -0.5 * (d / 10) ** 2
                if i:
                    e0, o0, _ = options[i - 1][pick[i - 1]]
                    straight = math.dist(points[i], points[i - 1]) / 1000
                    route = off - o0 if e == e0 and off >= o0 else 100 - o0 + g.distance(edges[e0][2], edges[e][1], 1e6) + off
                    s -= abs(route - straight) / 10
            return s

        best = max(itertools.product(range(3), repeat=5), key=total)
        chosen, _ = matching.viterbi(points, options, g, p)
        assert abs(total(best) - total([options[i].index(c) for i, c in enumerate(chosen)])) < 1e-9


def test_matching_and_inference_equal_plain_python(spark, sf_dir):
    """Candidates by a look at every edge, routes by a search of the whole graph, the best chain by dynamic programming."""
    import heapq

    p, edges = matching.HmmParams.for_noise(20), S.edges(spark, sf_dir)
    kept = thin.thin_global(reliability.reliability(S.noisy(spark, sf_dir).where("traj_id < 2")), 95, rel="w_rel", topology="no_new")
    net = [(r.edge_id, r.v_from, r.v_to, r.len_m, *(c for q in r["shape"] for c in q)) for r in edges.collect()]
    by, out = {e[0]: e for e in net}, {}
    for e in net:
        out.setdefault(e[1], []).append(e)

    def dijkstra(u, radius):
        best, heap = {u: (0.0, None)}, [(0.0, u)]
        while heap:
            d, x = heapq.heappop(heap)
            if d > best[x][0]:
                continue
            for e in out.get(x, ()):
                if d + e[3] <= radius and (e[2] not in best or d + e[3] < best[e[2]][0]):
                    best[e[2]] = (d + e[3], e)
                    heapq.heappush(heap, (d + e[3], e[2]))
        return best

    def near(x, y):
        got = []
        for e, _, _, _, ax, ay, bx, by_ in net:
            if min(ax, bx) - 1e5 - p.radius_m * 1e3 > x or max(ax, bx) + p.radius_m * 1e3 < x or min(ay, by_) - p.radius_m * 1e3 > y or max(ay, by_) + p.radius_m * 1e3 < y:
                continue
            dx, dy = bx - ax, by_ - ay
            t = max(0.0, min(1.0, ((x - ax) * dx + (y - ay) * dy) / (dx * dx + dy * dy)))
            d = math.hypot(x - ax - t * dx, y - ay - t * dy) / 1000
            if d <= p.radius_m:
                got.append((e, t * math.hypot(dx, dy) / 1000, d))
        return got

    got, paths = {}, {}
    for r in matching.match_hmm(kept, edges, p).collect():
        got.setdefault(r.traj_id, {})[r.seq] = r.edge_id
    for r in matching.recover(kept, edges, p).orderBy("pos").collect():
        paths.setdefault(r.traj_id, []).append(r.edge_id)
    trips_ = {}
    for r in kept.orderBy("seq").collect():
        trips_.setdefault(r.traj_id, []).append((r.seq, r.x_mm, r.y_mm))
    for trip, fixes in trips_.items():
        options = [near(x, y) for _, x, y in fixes]

        def move(i, a, b):
            straight = math.dist(fixes[i - 1][1:], fixes[i][1:]) / 1000
            if a[0] == b[0] and b[1] >= a[1]:
                return -abs(b[1] - a[1] - straight) / p.beta
            apart = dijkstra(by[a[0]][2], p.detour * straight + p.slack_m).get(by[b[0]][1])
            return -math.inf if apart is None else -abs(by[a[0]][3] - a[1] + apart[0] + b[1] - straight) / p.beta

        score = {o: -0.5 * (o[2] / p.sigma_z) ** 2 for o in options[0]}
        for i in range(1, len(fixes)):
            score = {b: max(s + move(i, a, b) for a, s in score.items()) - 0.5 * (b[2] / p.sigma_z) ** 2 for b in options[i]}
        mine = [next(o for o in options[i] if o[0] == got[trip][seq]) for i, (seq, _, _) in enumerate(fixes)]
        total = -0.5 * (mine[0][2] / p.sigma_z) ** 2 + sum(move(i, mine[i - 1], mine[i]) - 0.5 * (mine[i][2] / p.sigma_z) ** 2 for i in range(1, len(mine)))
        assert abs(total - max(score.values())) < 1e-3
        steps = [e for i, (e, _, _) in enumerate(mine) if not i or mine[i - 1][0] != e]
        length = by[steps[0]][3] + sum(dijkstra(by[a][2], 1e9)[by[b][1]][0] + by[b][3] for a, b in zip(steps, steps[1:]))
        assert abs(sum(by[e][3] for e in paths[trip]) - length) < 1e-3


def test_a_detour_beyond_the_first_corridor(spark):
    """A gap whose only route is 60 km long: two wider corridors later both ways agree."""
    line = [(0, 0), *((100, y) for y in range(0, 31_000, 1000)), *((200, y) for y in range(30_000, -1000, -1000)), (300, 0)]
    rows = [(i, i, i + 1, math.dist(*line[i : i + 2]), [tuple(1000 * c for c in q) for q in line[i : i + 2]]) for i in range(len(line) - 1)]
    edges = spark.createDataFrame(rows, "edge_id long, v_from long, v_to long, len_m double, shape array<struct<x_mm:long,y_mm:long>>")
    ends = spark.createDataFrame([(1, 0, 0), (1, 1, len(rows) - 1), (2, 0, len(rows) - 1), (2, 1, 0)], "traj_id long, pos int, edge_id long")
    whole, parts = ([tuple(r) for r in matching.infer_path(ends, edges, w).orderBy("traj_id", "pos").collect()] for w in (True, False))
    assert whole == parts == [*((1, i, i) for i in range(len(rows))), (2, 0, len(rows) - 1), (2, 1, 0)]  # no way back


def test_every_edge_within_radius_takes_part(spark):
    """A dozen nearer edges that lead nowhere do not hide the street driven on."""
    streets = [(0, 0, 1, 0, 0, 100, 0), (1, 1, 2, 100, 0, 200, 0), *((10 + i, 10 + 2 * i, 11 + 2 * i, 130 + i, 30, 170 + i, 30) for i in range(12))]
    rows = [(e, a, b, float(x1 - x0), [(x0 * 1000, y0 * 1000), (x1 * 1000, y1 * 1000)]) for e, a, b, x0, y0, x1, y1 in streets]
    edges = spark.createDataFrame(rows, "edge_id long, v_from long, v_to long, len_m double, shape array<struct<x_mm:long,y_mm:long>>")
    fixes = spark.createDataFrame([(1, 0, 50_000, 0), (1, 1, 150_000, 29_000)], "traj_id long, seq long, x_mm long, y_mm long")
    for whole in (True, False):
        got = matching.match_hmm(fixes, edges, matching.HmmParams(), whole).orderBy("seq").collect()
        assert [r.edge_id for r in got] == [0, 1]
        assert matching.match_cost(fixes, edges, matching.HmmParams(), whole).first().candidates == 2 * 14


def test_bounded_routes_do_not_stop_with_a_live_frontier(spark):
    edges = spark.createDataFrame([(i, i, i + 1, 100.0) for i in range(5)], "edge_id long, v_from long, v_to long, len_m double")
    start = spark.createDataFrame([(0,)], "v long")
    assert network.bounded_routes(edges, 500, start).count() == 6
    with pytest.raises(RuntimeError):
        network.bounded_routes(edges, 500, start, max_rounds=3)


def test_route_bound_holds_whatever_is_memoised():
    g = network.Graph([0, 1], [0, 1], [1, 2], [400.0, 400.0])
    assert g.distance(0, 2, 1000) == 800 and g.distance(0, 2, 700) == math.inf


def test_recovered_paths_are_connected_and_exact_without_noise(spark, sf_dir):
    edges = S.edges(spark, sf_dir)
    path = matching.recover(S.fixes(spark, sf_dir), edges, matching.HmmParams.for_noise(0))
    assert matching.broken_links(path, edges).count() == 0
    s = metrics.summary(metrics.score(S.truth(spark, sf_dir), path, edges)).first()
    assert s.error_rate < 0.15
    assert matching.broken_links(registry.QUERIES["infer_path"](spark, sf_dir), edges).count() == 0
    matched = matching.match_hmm(S.fixes(spark, sf_dir), edges, matching.HmmParams.for_noise(0))
    assert matching.broken_links(matching.infer_path(matching.dedupe_edges(matched), edges), edges).count() == 0


def test_corridors_match_like_the_whole_network(spark, sf_dir, tmp_path, monkeypatch):
    S.edges(spark, sf_dir).write.parquet(f"{tmp_path}/edges")
    kept = trips.resample(S.noisy(spark, sf_dir, 20), 7).select("traj_id", "seq", "x_mm", "y_mm")
    off = kept.where("traj_id = 0").select(F.lit(-1).cast("long").alias("traj_id"), "seq", F.col("x_mm") + 10**9, "y_mm")
    kept.union(off.toDF(*kept.columns)).write.parquet(f"{tmp_path}/kept")
    edges, kept, p = spark.read.parquet(f"{tmp_path}/edges"), spark.read.parquet(f"{tmp_path}/kept"), matching.HmmParams.for_noise(20)

    def rows(df):
        return sorted(map(tuple, df.collect()))

    nearest = matching.dedupe_edges(network.match_nearest(network.candidates(kept, edges, 60)))
    calls = [lambda: matching.match_hmm(kept, edges, p), lambda: matching.recover(kept, edges, p), lambda: matching.infer_path(nearest, edges)]
    whole = [rows(f()) for f in calls]
    monkeypatch.setattr(network, "BROADCAST_EDGES", 1000)  # the whole network now refuses to be collected
    with pytest.raises(ValueError):
        network.Graph.collect(edges)
    assert all(whole) and [rows(f()) for f in calls] == whole


def test_detour_that_leaves_the_corridor(spark):
    """Over a river: 200 m apart, 6.1 km by road."""
    line = [(0, 0), *((100, y) for y in range(0, 3100, 100)), *((200, y) for y in range(3000, -100, -100)), (300, 0)]
    rows = [(i, i, i + 1, 100.0, [tuple(1000 * c for c in q) for q in line[i : i + 2]]) for i in range(len(line) - 1)]
    edges = spark.createDataFrame(rows, "edge_id long, v_from long, v_to long, len_m double, shape array<struct<x_mm:long,y_mm:long>>")
    fixes = spark.createDataFrame([(1, 0, 50_000, 0), (1, 1, 250_000, 0)], "traj_id long, seq long, x_mm long, y_mm long")
    ends = spark.createDataFrame([(1, 0, 0), (1, 1, len(rows) - 1)], "traj_id long, pos int, edge_id long")
    for f in (lambda w: matching.recover(fixes, edges, matching.HmmParams(radius_m=20), w), lambda w: matching.infer_path(ends, edges, w)):
        whole, parts = ([tuple(r) for r in f(w).orderBy("pos").collect()] for w in (True, False))
        assert whole == parts == [(1, i, i) for i in range(len(rows))]


def test_measures(spark):
    edges = spark.createDataFrame([(i, i, i + 1, 100.0) for i in range(8)], "edge_id long, v_from long, v_to long, len_m double")
    path = lambda *e: spark.createDataFrame([(1, i, x) for i, x in enumerate(e)], "traj_id long, pos int, edge_id long")
    for pred, error, hmm in ((path(0, 1, 2, 3), 0, 0), (path(4, 5, 6, 7), 1, 2), (path(0, 1, 4, 5), 0.5, 1), (path(0).limit(0), 1, 1)):
        r = metrics.score(path(0, 1, 2, 3), pred, edges).first()
        assert (r.error_rate, r.hmm_error) == (error, hmm) and r.d_minus + r.len_hit == r.len_true
    assert metrics.score(path(0, 0, 1), path(0, 1), edges).first().len_hit == 200
    assert metrics.score(path(0, 0, 1), path(0, 1), edges, as_set=True).first().error_rate == 0


def test_thinning_helps_dense_noisy_and_hurts_sparse(spark):
    """The reported directions: dense and noisy, 90 % beats raw; sparse, 90 % loses to 30 %."""
    d = "/root/testdata/sf0.001"
    rows = X.grid(spark, d, [{"fpl": 40, "sigma": 30, "step": 1, "method": m, "fleet": "all"} for m in ("raw", "ss", "gs")] + [{"fpl": 40, "sigma": 30, "step": 15, "method": "gs", "pct": p, "fleet": "all"} for p in (30, 90)]).collect()
    e = {(r.method, r.step_s, r.pct): r.error_rate for r in rows}
    assert e["gs", 1, 90] < e["raw", 1, 0] - 0.1
    assert e["gs", 15, 90] > e["gs", 15, 30]


def test_work_counters_follow_the_reported_order(spark, sf_dir):
    rows = {r.method: r for r in X.thin_work(spark, sf_dir, "all", 20, (1,), fpl=10).collect()}
    assert rows["sws"].n_kept == rows["is"].n_kept and rows["gs"].crossing_tests > 0
    work = {r.method: r.moves for r in X.match_work(spark, sf_dir, "all", (5,), (1,), fpl=10).collect()}
    assert work["gs"] < work["raw"] / 2


@pytest.mark.parametrize("files", [1, 4])
def test_stream_equals_batch(spark, sf_dir, tmp_path, files):
    rows = S.noisy(spark, sf_dir).select("traj_id", "seq", "x_mm", "y_mm")
    ends = rows.select("traj_id").distinct().selectExpr("traj_id", f"{1 << 40} as seq", "cast(null as long) as x_mm", "cast(null as long) as y_mm")
    cut = -(-1000 // files)
    for i in range(files):
        part = rows.where(f"seq >= {i * cut} and seq < {(i + 1) * cut}")
        (part.union(ends) if i == files - 1 else part).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    for method, mode, batch in (("sliding", "append", thin.thin_sliding(rows, 80, 16, "area")), ("incremental", "update", thin.thin_incremental(rows, 80, "area"))):
        changes = windows.run_to_files(online.thin_stream(stream, method, 80, 16, "area"), mode)
        want = sorted((r.traj_id, r.seq) for r in batch.collect())
        assert sorted((r.traj_id, r.seq) for r in online.settle(changes).collect()) == want


@pytest.mark.parametrize("deal, delay, some_late", [("seq % 4", None, False), ("(seq + 37 * (seq % 3)) div 250", 80, False), ("seq % 4", 100, True)])
def test_stream_of_files_out_of_order(spark, sf_dir, tmp_path, deal, delay, some_late):
    rows = S.noisy(spark, sf_dir).select("traj_id", "seq", "ts", "x_mm", "y_mm").where("traj_id < 3").withColumn("file", F.expr(deal)).cache()
    ends = rows.select("traj_id").distinct().selectExpr("traj_id", f"{1 << 40} as seq", "cast(null as timestamp) as ts", "cast(null as long) as x_mm", "cast(null as long) as y_mm")
    for i in sorted(r.file for r in rows.select("file").distinct().collect()):
        rows.where(F.col("file") == i).drop("file").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    ends.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(ends.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    for method, mode in (("sliding", "append"), ("incremental", "update")):
        changes = windows.run_to_files(online.thin_stream(stream, method, 80, 16, "area", delay_s=delay), mode)
        late = changes.where("op = 'late'").select("traj_id", "seq")
        fed = rows.join(late, ["traj_id", "seq"], "left_anti")
        batch = thin.thin_sliding(fed, 80, 16, "area") if method == "sliding" else thin.thin_incremental(fed, 80, "area")
        assert (late.count() > 0) == some_late
        assert sorted((r.traj_id, r.seq) for r in online.settle(changes).collect()) == sorted((r.traj_id, r.seq) for r in batch.collect())
    rows.unpersist()


def test_reliable_stream_equals_batch_and_trips_time_out(spark, sf_dir, tmp_path):
    """No end marks: a trip ends when the watermark is a minute past it, moved on by a far later trip."""
    rows = S.noisy(spark, sf_dir).select("traj_id", "seq", "ts", "t_s", "x_mm", "y_mm").where("traj_id < 3").cache()
    for i in range(3):
        rows.where(f"seq % 300 div 100 = {i} and seq div 300 = 0").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    fed = rows.where("seq < 300")
    for i in range(2):
        later = fed.limit(1).select(F.lit(99 + i).cast("long").alias("traj_id"), F.lit(0).cast("long").alias("seq"), F.expr("timestamp'2031-01-01' + interval 1 day"), "t_s", "x_mm", "y_mm")
        later.toDF(*rows.columns).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    for method, mode in (("sliding", "append"), ("incremental", "update")):
        changes = windows.run_to_files(online.thin_stream(stream, method, 80, 16, delay_s=5, timeout_s=60, reliable=True), mode)
        rel = reliability.reliability(fed)
        batch = thin.thin_sliding(rel, 80, 16, rel="w_rel") if method == "sliding" else thin.thin_incremental(rel, 80, rel="w_rel")
        assert changes.where("op = 'late'").count() == 0
        assert sorted((r.traj_id, r.seq) for r in online.settle(changes).where("traj_id < 3").collect()) == sorted((r.traj_id, r.seq) for r in batch.collect())
    rows.unpersist()


def test_online_state_is_bounded_and_counts_late_fixes():
    s, x, y = online.SlidingState(80, 8, "area"), [random.Random(3).randint(0, 10**6) for _ in range(3000)], list(range(3000))
    out = []
    for i in range(3000):
        out += s.push(i, x[i], y[i])
        assert len(s.kept) <= 10
    assert s.push(5, 0, 0) == [] and s.late == 1
    assert [f[0] for f in out + s.flush()] == K.sliding(x, y, 80, 8, "area")[0]


def test_sql_surface(spark, sf_dir):
    sqlapi.register(spark, sf_dir)
    got = spark.sql("select * from thin_trace('sliding', 80, 16, 'area', table(fixes) partition by traj_id)")
    want = thin.thin_sliding(S.noisy(spark, sf_dir), 80, 16, "area")
    assert sorted((r.traj_id, r.seq) for r in got.collect()) == sorted((r.traj_id, r.seq) for r in want.collect())
    r = spark.sql("select w_angular(0, 0, 1000, 500, 3000, 0) a, w_area(0, 0, 1000, 500, 3000, 0) b, w_norm_linear(0, 0, 1000, 500, 3000, 0) c, w_height(0, 0, 1000, 500, 3000, 0) d, w_length_biased(0, 0, 1000, 500, 3000, 0) e, seg_cross(0, 0, 10, 10, 10, 0, 0, 10) x").first()
    p = (0, 0, 1000, 500, 3000, 0)
    assert [round(v, 9) for v in r[:5]] == [round(W.scalar(n)(*p), 9) for n in ("angular", "area", "norm_linear", "height", "length_biased")] and r.x


def test_relational_and_io(spark, sf_dir, tmp_path):
    fix = S.noisy(spark, sf_dir).select("traj_id", "seq", "ts", "t_s", "x_mm", "y_mm").where("traj_id = 1")
    n = fix.count()
    for fmt in ("parquet", "orc", "json", "csv"):
        path = str(tmp_path / fmt)
        (fix.write.option("header", True) if fmt == "csv" else fix.write).format(fmt).save(path)
        assert io.read_fixes(spark, path, fmt).count() == n
    io.write_by_day(fix, str(tmp_path / "days"))
    assert spark.read.parquet(str(tmp_path / "days")).count() == n
    spans = spark.createDataFrame([(1, 10.0, 19.0)], "traj_id long, a double, b double")
    assert relational.interval_join(fix, spans, ["traj_id"], "t_s", "a", "b", 60).count() == 10
    x, y = to_local_xy(F.lit(0.0), F.lit(-179.9), F.lit(0.0), F.lit(179.9))
    r = spark.range(1).select(x.alias("x"), haversine_m(F.lit(0.0), F.lit(179.9), F.lit(0.0), F.lit(-179.9)).alias("d"), path_wkt(F.array(F.struct(F.lit(1500).alias("x_mm"), F.lit(0).alias("y_mm")))).alias("w")).first()
    assert abs(r.x / 1000 - r.d) < 1 and r.w == "LINESTRING (1.500 0.000)"


def test_capped_trips_meet_and_thin_alike(spark, sf_dir):
    df = trips.cap_trips(S.noisy(spark, sf_dir), 150)
    assert df.groupBy("traj_id", "part_id").count().agg(F.max("count")).first()[0] <= 150
    kept = thin.thin_global(df, 80, "area", topology="off", keys=("traj_id", "part_id"))
    ends = df.groupBy("traj_id", "part_id").agg(F.min("seq").alias("a"), F.max("seq").alias("b")).collect()
    have = {(r.traj_id, r.part_id, r.seq) for r in kept.collect()}
    assert all((r.traj_id, r.part_id, s) in have for r in ends for s in (r.a, r.b))
    share = kept.select("traj_id", "seq").distinct().count() / S.noisy(spark, sf_dir).count()
    assert 0.19 < share < 0.21  # as uncapped, but for the fixes that pieces share


def test_sources_and_sinks(spark, sf_dir, tmp_path):
    fix = S.noisy(spark, sf_dir).select("traj_id", "seq", "ts", "t_s", "x_mm", "y_mm").where("traj_id = 1")
    fix.write.parquet(str(tmp_path / "p"))
    from tracekit.schema import FIX

    assert windows.run_to_files(io.stream_fixes(spark, str(tmp_path / "p"), schema=fix.schema), "append").count() == fix.count()
    assert FIX.names
    rate = io.rate_fixes(spark, 50, 5)
    assert rate.isStreaming and rate.columns == ["traj_id", "seq", "ts", "x_mm", "y_mm"]
    io.write_bucketed(fix, "bucketed_fixes", 4)
    plan = spark.table("bucketed_fixes").groupBy("traj_id").count()._jdf.queryExecution().executedPlan().toString()
    assert spark.table("bucketed_fixes").count() == fix.count() and "Exchange" not in plan
    spark.sql("drop table bucketed_fixes")
    scores = metrics.score(S.truth(spark, sf_dir), S.truth(spark, sf_dir), S.edges(spark, sf_dir))
    r = relational.approximate_profile(scores, S.truth(spark, sf_dir)).first()
    exact = S.truth(spark, sf_dir).select("edge_id").distinct().count()
    assert abs(r.edges - exact) < 0.1 * exact and r.median_error == 0


def test_plans_exchange_once_before_the_kernel(spark, sf_dir):
    df = thin.thin_global(reliability.reliability(spark.read.parquet(f"{sf_dir}/lineitem.parquet").selectExpr("l_suppkey traj_id", "l_orderkey seq", "0D t_s", "l_partkey x_mm", "l_partkey y_mm")), 90, rel="w_rel")
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 1 and "ReadSchema: struct<l_orderkey:bigint,l_partkey:bigint,l_suppkey:bigint>" in plan


def test_entry_points(spark):
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries())
    assert e.entry(spark).count() > 0
