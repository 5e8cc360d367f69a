"""Registered queries: each applies one method, variant, baseline or measure to whole fixture tables."""

from __future__ import annotations

import uuid
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tracekit.functions import weights as W
from tracekit.functions.geometry import path_wkt
from tracekit.operators import matching, metrics, network, relational, reliability, thin, trips
from tracekit.plans import experiments as X
from tracekit.sources import fixtures as S
from tracekit.sources import io
from tracekit.streaming import online, windows

SIGMA = 20
QUERIES: dict = {}


def _register(f, name=None):
    QUERIES[name or f.__name__] = f
    return f


def _fixes(spark, d, **o):
    return S.noisy(spark, d, SIGMA, **o)


def _triangle() -> tuple:
    from pyspark.sql import Window

    w = Window.partitionBy("traj_id").orderBy("seq")
    return tuple(c for f in (F.lag, lambda x: F.col(x), F.lead) for c in ((f("x_mm"), f("y_mm")) if f not in (F.lag, F.lead) else (f("x_mm").over(w), f("y_mm").over(w))))


def _weighed(df: DataFrame, name: str) -> DataFrame:
    a, b, c, d, e, f = _triangle()
    rows = df.select("*", a.alias("_ax"), b.alias("_ay"), e.alias("_cx"), f.alias("_cy"))
    value = W.column(name, "_ax", "_ay", "x_mm", "y_mm", "_cx", "_cy")
    return rows.withColumn("w", F.when(F.col("_ax").isNotNull() & F.col("_cx").isNotNull(), value)).drop("_ax", "_ay", "_cx", "_cy")


_register(lambda s, d: S.vertices(s, d), "lattice_vertices")
_register(lambda s, d: S.edges(s, d).select("edge_id", "v_from", "v_to", F.round("len_m", 6).alias("len_m")), "lattice_edges")
_register(lambda s, d: S.truth(s, d), "truth_path")
_register(lambda s, d: _fixes(s, d).select("traj_id", "seq", "x_mm", "y_mm"), "noisy_fixes_s20")
_register(lambda s, d: trips.resample(_fixes(s, d), 5).select("traj_id", "seq", "x_mm", "y_mm"), "resample_5s")
_register(lambda s, d: trips.profile(_fixes(s, d, gaps=True)), "fix_profile")
_register(lambda s, d: trips.split_trips(_fixes(s, d, gaps=True), 5).groupBy("traj_id", "trip_id").agg(F.count(F.lit(1)).alias("n_fixes"), F.min("seq").alias("first_seq")), "trip_split_gap")
for _n in W.names():
    _register(lambda s, d, n=_n: _weighed(_fixes(s, d), n).select("traj_id", "seq", F.round("w", 6).alias("w")), f"w_{_n}")


def _rel(s, d, *cols, places=3, **o):
    return reliability.reliability(_fixes(s, d), **o).select("traj_id", "seq", *(F.round(c, places).alias(c) for c in cols))


_register(lambda s, d: _rel(s, d, "density", places=9), "density_k4")
_register(lambda s, d: _rel(s, d, "speed", places=6), "speed_k1")
_register(lambda s, d: _rel(s, d, "w_density", "w_speed", "w_rel"), "reliability_k4")
_register(lambda s, d: _rel(s, d, "w_rel", parts=("density",)), "reliability_density_only")
_register(lambda s, d: _rel(s, d, "w_rel", parts=("speed",)), "reliability_speed_only")
_register(lambda s, d: _weighed(reliability.reliability(_fixes(s, d)), "area").select("traj_id", "seq", F.round(W.combine(F.col("w") / 1e6, F.col("w_rel")), 1).alias("w")), "combined_weight")
_register(lambda s, d: relational.lowest_k(_weighed(_fixes(s, d), "area"), "w", 5).select("traj_id", "seq", F.round("w", 6).alias("w"), "rank"), "topk_lowest_weight")


@_register
def rel_worked_example(s, d):
    """Both measures and their weights at uneven intervals, one fix an event (tests hold the figure's line itself)."""
    places = {"density": 9, "speed": 9, "w_density": 3, "w_speed": 3}
    return reliability.reliability(S.irregular(s, d)).select("traj_id", "seq", *(F.round(c, n).alias(c) for c, n in places.items()))


_KEPT = ("traj_id", "seq")


def _both_weights(s, d):
    """Area in square metres and reliability of every fix that has both neighbours."""
    rows = _weighed(reliability.reliability(_fixes(s, d)), "area").where("w is not null")
    return rows.select("traj_id", "seq", (F.col("w") / 1e6).alias("wg"), F.col("w_rel").alias("wr"))


def _combined(mode: str, places: int):
    def query(s, d):
        return _both_weights(s, d).select(*_KEPT, F.round(W.combine(F.col("wg"), F.col("wr"), mode), places).alias("w"))

    return query


_register(_combined("min", 7), "combined_min")
_register(_combined("sum", 3), "combined_sum")
_register(_combined("geometric", 4), "combined_geometric")
_register(lambda s, d: _both_weights(s, d).select(*_KEPT, F.round(W.combine_ranks("wg", "wr"), 6).alias("w")), "combined_rank_sum")


@_register
def w_user(s, d):
    """A user's weight, registered in column and scalar form: the shorter of both legs."""
    legs = lambda p: [(p[i] - p[i + 2]) ** 2 + (p[i + 1] - p[i + 3]) ** 2 for i in (0, 2)]
    W.register_weight("shorter_leg", lambda *p: F.sqrt(F.least(*legs([F.col(c) for c in p])).cast("double")) / 1000.0, lambda *p: min(legs(p)) ** 0.5 / 1000.0)
    try:
        return _weighed(_fixes(s, d), "shorter_leg").select(*_KEPT, F.round("w", 6).alias("w"))
    finally:
        W.forget_weight("shorter_leg")


_register(lambda s, d: thin.thin_incremental(_fixes(s, d), 80, "area").select(*_KEPT), "thin_incremental_area_80")
_register(lambda s, d: thin.thin_incremental(reliability.reliability(_fixes(s, d)), 80, rel="w_rel").select(*_KEPT), "thin_incremental_reliable")
_register(lambda s, d: thin.thin_sliding(_fixes(s, d), 80, 3, "area").select(*_KEPT), "thin_sliding_k3")
_register(lambda s, d: thin.thin_sliding(_fixes(s, d), 80, 16, "area").select(*_KEPT), "thin_sliding_k16_80")
_register(lambda s, d: thin.thin_sliding_fold(_fixes(s, d), 90, 16).select(*_KEPT), "thin_sliding_fold_k16_90")
_register(lambda s, d: thin.thin_global(_fixes(s, d), 80, "area", topology="off").select(*_KEPT), "thin_global_off_80")
_register(lambda s, d: thin.thin_global(_fixes(s, d), 80, "area", topology="no_new").select(*_KEPT), "thin_global_no_new")
_register(lambda s, d: thin.thin_global(_fixes(s, d), 80, "area", topology="strict").select(*_KEPT), "thin_global_strict")
_register(lambda s, d: thin.thin_global(reliability.reliability(_fixes(s, d)), 90, rel="w_rel", topology="no_new").select(*_KEPT), "thin_global_reliable_90")
_register(lambda s, d: thin.self_intersections(_fixes(s, d)), "self_crossings")
_register(lambda s, d: thin.self_intersections(_fixes(s, d), "sweep"), "self_crossings_sweep")
_register(lambda s, d: thin.spatial_sample(_fixes(s, d), 50).select(*_KEPT), "spatial_sample_50m")
_register(lambda s, d: thin.spatial_sample_to_ratio(_fixes(s, d), 80).select(*_KEPT), "spatial_sample_matched")
_register(lambda s, d: thin.raw(_fixes(s, d)).select(*_KEPT), "raw_trace")


def _plane_log(s, d, method):
    """What a buffer of four fixes drops as each trace's events arrive, by height; tests hold the figures' plane itself."""
    log = method(S.irregular(s, d), weight="height", capacity=4, output="log")
    return log.select("traj_id", F.col("step").cast("int").alias("step"), F.col("dropped_seq").cast("int").alias("dropped_node"), F.col("arrivals").cast("int").alias("arrivals"))


_register(lambda s, d: _plane_log(s, d, thin.thin_incremental), "fig3_trace")
_register(lambda s, d: _plane_log(s, d, lambda df, **o: thin.thin_sliding(df, window=3, **o)), "fig4_trace")


def _union(frames):
    return reduce(DataFrame.union, frames)


def _prefix(s, d, n, sigma):
    """The first n fixes of every trace."""
    return S.noisy(s, d, sigma).where(F.col("seq") < n)


@_register
def fig1_87_to_8(s, d):
    """90 % global thinning of every trace's first 87 fixes, and which of them are stops."""
    return thin.thin_global(_prefix(s, d, 87, SIGMA), 90, "area", topology="off").join(S.fixes(s, d).select(*_KEPT, "is_stop"), list(_KEPT)).select(*_KEPT, "is_stop")


@_register
def weights_308_15(s, d):
    """95 % global thinning of every trace's first 308 fixes under the three main weights, noisy."""
    return _union([thin.thin_global(_prefix(s, d, 308, SIGMA), 95, w, topology="off").select(F.lit(w).alias("weight"), *_KEPT) for w in ("angular", "area", "norm_linear")])


def _near(s, d):
    return network.candidates(_fixes(s, d), S.edges(s, d), 60)


def _nearest(s, d):
    return network.match_nearest(_near(s, d))


_register(lambda s, d: _near(s, d).groupBy("traj_id", "seq").agg(F.count(F.lit(1)).alias("n"), F.sum(F.round(F.col("dist_m") * 1000).cast("long")).alias("dist_mm"), F.sum("edge_id").alias("edge_sum")), "candidates_r60")
_register(lambda s, d: _nearest(s, d).select("traj_id", "seq", "edge_id", "dist_m"), "match_nearest")
_register(lambda s, d: matching.dedupe_edges(_nearest(s, d)), "dedupe_edges")
_register(lambda s, d: matching.infer_path(matching.dedupe_edges(_nearest(s, d)), S.edges(s, d)), "infer_path")


@_register
def bounded_routes_400m(s, d):
    routes = network.bounded_routes(S.edges(s, d), 400)
    return routes.groupBy("src").agg(F.count(F.lit(1)).alias("n"), F.sum("dist_mm").alias("dist_mm"), F.sum("prev_edge").alias("edge_sum"))


@_register
def move_scores(s, d):
    """Emission and transition of the nearest-edge matches, every fifth second, with routes from the table up to 400 m."""
    fixes, edges = trips.resample(_fixes(s, d), 5), S.edges(s, d)
    near = network.match_nearest(network.candidates(fixes, edges, 60))
    return metrics.rounded(matching.moves(near, fixes, edges, network.bounded_routes(edges, 400), _HMM), 4)




@_register
def broken_links(s, d):
    """Gaps of the perturbed paths without their turned edges: one row a place, the true edge where both stand."""
    gapped = _perturbed(s, d).join(S.truth(s, d), ["traj_id", "pos", "edge_id"], "left_semi")
    return matching.broken_links(gapped, S.edges(s, d)).select("traj_id", "pos")


_HMM = matching.HmmParams.for_noise(SIGMA)
_register(lambda s, d: metrics.rounded(matching.match_hmm(thin.thin_global(reliability.reliability(_fixes(s, d)), 90, rel="w_rel", topology="off"), S.edges(s, d), _HMM)), "match_hmm")


@_register
def flagship_recover(s, d):
    """Global thinning by 90 %, matching, inference and scores of every trip."""
    return _cell(s, d, sigma=SIGMA, step=1, method="gs", pct=90)


def _cell(s, d, **setting):
    return metrics.rounded(X.cells(s, d, [{"fleet": "all", "fpl": 10, **setting}]).drop("setting"))


_register(lambda s, d: _cell(s, d, sigma=SIGMA, method="raw"), "score_raw")
_register(lambda s, d: metrics.rounded(metrics.score(S.truth(s, d), S.truth(s, d), S.edges(s, d))), "score_identity")


def _perturbed(s, d):
    true, edges = S.truth(s, d), S.edges(s, d)
    turned = true.where("pos % 11 = 0").join(edges, "edge_id").select("traj_id", "pos", (4 * F.col("v_to") + (F.col("edge_id") + 2) % 4).alias("edge_id"))
    return true.where("pos % 7 <> 0").select("traj_id", "pos", "edge_id").union(turned)


def _scores(s, d):
    return metrics.score(S.truth(s, d), _perturbed(s, d), S.edges(s, d))


def _regional(s, d):
    return relational.with_region(_scores(s, d), *(S.read(s, d, t) for t in ("customer", "nation", "region")))


_register(lambda s, d: metrics.rounded(_scores(s, d)), "score_perturbed")
_register(lambda s, d: _regional(s, d).rollup("r_name", "n_name").agg(F.count(F.lit(1)).alias("trips"), F.round(F.sum("len_hit"), 3).alias("len_hit"), F.round(F.sum("len_true"), 3).alias("len_true")), "score_rollup_region")
_register(lambda s, d: relational.error_cube(_regional(s, d).withColumn("fleet", F.when(F.col("traj_id") % 2 == 0, "A").otherwise("B")), "fleet", "r_name"), "error_cube")
_register(lambda s, d: relational.multiset_intersect(S.truth(s, d).select("traj_id", "edge_id"), _perturbed(s, d).select("traj_id", "edge_id")).groupBy("traj_id", "edge_id").agg(F.count(F.lit(1)).alias("n")), "edge_multiset_intersect")


@_register
def improvement_gs90(s, d):
    """Gain of 90 % global thinning over raw, both recovered in one pass."""
    both = X.cells(s, d, [{"fleet": "all", "fpl": 10, "sigma": 30, "method": m} for m in ("raw", "gs")])
    return metrics.rounded(metrics.improvement(*(both.where(F.col("setting") == i) for i in (0, 1))))


_register(lambda s, d: metrics.rounded(metrics.improvement(_scores(s, d), metrics.score(S.truth(s, d), S.truth(s, d), S.edges(s, d)))), "improvement_perturbed")
_register(lambda s, d: metrics.rounded(metrics.summary(_scores(s, d))), "score_summary")
_register(lambda s, d: metrics.rounded(metrics.score(S.truth(s, d), _perturbed(s, d), S.edges(s, d), as_set=True)), "score_as_set")
_register(lambda s, d: metrics.rounded(metrics.compression(_fixes(s, d), thin.thin_global(_fixes(s, d), 90, topology="strict"))), "compression_strict_90")
_register(lambda s, d: metrics.rounded(metrics.compression(_fixes(s, d), _kept(s, d))), "compression_sliding_80")
_register(lambda s, d: metrics.rounded(trips.advise_ratio(trips.profile(_fixes(s, d))).select("traj_id", "median_step_s", F.col("advised_pct").cast("int").alias("advised_pct"))), "advised_ratio")
_register(lambda s, d: trips.resample_first(S.irregular(s, d), 86_400).select("traj_id", "seq"), "resample_first_daily")
_register(lambda s, d: trips.select_fixes(_fixes(s, d), range(1, 100, 3), "2024-01-01 00:01:00", "2024-01-01 00:05:00", (500_000, 500_000, 3_000_000, 3_000_000)).select(*_KEPT), "filtered_fixes")
_register(lambda s, d: trips.cap_trips(_fixes(s, d), 100).groupBy("traj_id", "part_id").agg(F.count(F.lit(1)).alias("n"), F.min("seq").alias("first_seq")), "capped_trips")
_register(lambda s, d: relational.error_sets(_regional(s, d), "r_name", "n_name"), "error_grouping_sets")
_register(lambda s, d: relational.error_percentiles(_regional(s, d), "r_name"), "error_percentiles")
_register(lambda s, d: relational.multiset_except(S.truth(s, d).select("traj_id", "edge_id"), _perturbed(s, d).select("traj_id", "edge_id")).groupBy("traj_id", "edge_id").agg(F.count(F.lit(1)).alias("n")), "edge_multiset_except")
_register(lambda s, d: S.truth(s, d).select("edge_id").intersect(_perturbed(s, d).select("edge_id")), "edge_set_intersect")
_register(lambda s, d: relational.trip_json(S.truth(s, d)), "truth_json")
_register(lambda s, d: S.truth(s, d).join(S.edges(s, d).select("edge_id", "len_m"), "edge_id").groupBy("traj_id").agg(F.round(relational.path_len("len_m"), 3).alias("len_m")), "path_length_udf")


@_register
def stop_interval_join(s, d):
    """Fixes within the time span of a stop leg of their trip, a join on time buckets."""
    spans = S.legs(s, d).where("is_stop").select("traj_id", F.col("legno").alias("stop_no"), (F.col("legno") * 10).cast("double").alias("a"), (F.col("legno") * 10 + 9).cast("double").alias("b"))
    return relational.interval_join(_fixes(s, d).select(*_KEPT, "t_s"), spans, ["traj_id"], "t_s", "a", "b", 60.0).select(*_KEPT, "stop_no")




def _kept(s, d):
    return thin.thin_sliding(_fixes(s, d), 80, 16, "area")


_register(lambda s, d: metrics.stop_survival(_fixes(s, d), _kept(s, d)), "stop_survival")
_register(lambda s, d: relational.dropped(_fixes(s, d), _kept(s, d)).select(*_KEPT), "kept_vs_dropped_anti")


@_register
def asof_leg(s, d):
    e = S.read(s, d, "events")
    buys = e.where("event_type = 'purchase'").groupBy("user_id", "ts").agg(F.max("event_id").alias("purchase_id"))
    return relational.asof_join(e.select("event_id", "user_id", "ts"), buys, ["user_id"], "ts", "ts", ["purchase_id"]).select("event_id", "user_id", "purchase_id")


@_register
def truth_wkt(s, d):
    """Each true path as text."""
    spots = S.truth(s, d).join(S.edges(s, d).select("edge_id", "shape"), "edge_id")
    line = F.transform(F.array_sort(F.collect_list(F.struct("pos", F.col("shape")[0].alias("p")))), lambda x: x["p"])
    return spots.groupBy("traj_id").agg(path_wkt(line).alias("wkt"))


def _drained(df, mode):
    return windows.run_to_files(df, mode)


_register(lambda s, d: _drained(windows.tumbling_counts(windows.event_stream(s, d)), "complete"), "stream_tumbling")
_register(lambda s, d: _drained(windows.sliding_value(windows.event_stream(s, d)), "complete"), "stream_sliding")
_register(lambda s, d: _drained(windows.session_trips(windows.event_stream(s, d)), "complete"), "stream_session")
_register(lambda s, d: _drained(windows.first_seen(windows.event_stream(s, d), ("user_id", "event_type"), "40 days").select("user_id", "event_type"), "append"), "stream_first_seen")
_register(lambda s, d: _drained(windows.with_network(windows.event_stream(s, d).select("event_id", "ts", F.col("user_id").alias("c_custkey")), S.read(s, d, "customer").select("c_custkey", "c_nationkey"), "c_custkey"), "append").select("event_id", "c_custkey", "c_nationkey"), "stream_static_join")


@_register
def stream_thin_parity(s, d):
    """Sliding-window thinning of the fixes arriving in several files, an end mark per trip in the last."""
    folder = f"{io.shared_folder(s)}/{uuid.uuid4().hex}"
    rows = _fixes(s, d).select("traj_id", "seq", "x_mm", "y_mm")
    ends = rows.select("traj_id").distinct().select("traj_id", F.lit(1 << 40).alias("seq"), F.lit(None).cast("long").alias("x_mm"), F.lit(None).cast("long").alias("y_mm"))
    for lo in range(0, 1200, 300):
        part = rows.where(f"seq >= {lo} and seq < {lo + 300}") if lo < 900 else rows.where(f"seq >= {lo}").union(ends)
        part.coalesce(1).write.mode("append").parquet(f"{folder}/in")
    stream = s.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(f"{folder}/in")
    out = online.thin_stream(stream, "sliding", 80, 16, "area").writeStream.format("parquet").option("path", f"{folder}/out").option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
    out.awaitTermination()
    return s.read.parquet(f"{folder}/out").select("traj_id", "seq")


# Experiment workloads, on the dense fixture (fpl 40).  gs: no crossing
# is added, gs_no_new: no bridging segment crosses anything, gs_strict: none removed either, gs_off: no look at crossings.  The experiments module runs any other cell.
_NOISE = (1, 5, 20, 30, 50)
for _fleet in "AB":
    for _step in (1, 5):
        _register(lambda s, d, f=_fleet, t=_step: X.methods_by_noise(s, d, f, _NOISE, (t,)), f"exp_methods_{_fleet.lower()}_{_step}s")
_register(lambda s, d: X.topologies(s, d, "B", (30,), (1, 5)), "exp_topologies")
_register(lambda s, d: X.surface(s, d, "B", (1, 30)), "exp_surface_gs70")
for _step in (1, 5, 10, 15):
    _register(lambda s, d, t=_step: X.ratios(s, d, "B", (5, 30), (t,)), f"exp_ratios_{_step}s")
_register(lambda s, d: X.match_work(s, d, "B", (5,), (1, 10, 30)), "exp_match_work")
_register(lambda s, d: X.as_frame(s, X.match_seconds(s, d, sigmas=(5,), steps=(1, 10, 30))), "exp_match_seconds")
_register(lambda s, d: X.thin_work(s, d, "B", 20, (1, 5, 10)), "exp_thin_work")
_register(lambda s, d: X.as_frame(s, X.thin_seconds(s, d)), "exp_thin_seconds")
_register(lambda s, d: thin.thin_sliding(S.supplier_curves(s, d), 80, 16, "area", output="cost").select("traj_id", "n_in", "n_kept"), "lineitem_curve_thin")
