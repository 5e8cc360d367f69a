"""Kernels of the JVM against the Python kernels and the frames of fixes."""

import random

import pytest
from pyspark.sql import functions as F

from tracekit.operators import jvm
from tracekit.operators import kernels as K
from tracekit.plans import experiments as X
from tracekit.plans import queries as Q
from tracekit.sources import fixtures as S


def test_noise_equals_that_of_the_frames(spark, sf_dir):
    assert jvm.ready(spark)
    for sigma in (0, 20):
        made = jvm.drive(spark, F.col("traj_id"), F.col("legs"), 10, 5, sigma)
        got = S.drives(spark, sf_dir, True, 0).select("traj_id", F.inline(made))
        want = X.trips.resample(S.add_noise(X.fleet_fixes(spark, sf_dir, "A", 10), sigma), 5).select("traj_id", "seq", "t_s", "x_mm", "y_mm")
        assert got.count() == want.count() > 0 and got.exceptAll(want).isEmpty()


@pytest.mark.parametrize("method", ["ss", "gs", "gs_no_new", "gs_strict", "gs_off", "is", "sws"])
def test_thinning_equals_the_python_kernels(spark, method):
    trips = {}
    for n in (0, 1, 2, 3, 60, 400):
        r, at = random.Random(n), [0, 0]
        trips[n] = [(i, float(i), *(at := [c + r.randint(-9000, 12000) for c in at])) for i in range(n)]
    frame = spark.createDataFrame([(n, f[::-1]) for n, f in trips.items()], "traj_id long, fixes array<struct<seq: long, t_s: double, x_mm: long, y_mm: long>>")
    for pct in (30, 90):
        got = {r.traj_id: list(r.seq) for r in frame.select("traj_id", jvm.thin(spark, F.col("fixes"), method, pct).alias("seq")).collect()}
        for n, fixes in trips.items():
            x, y = [f[2] for f in fixes], [f[3] for f in fixes]
            topology = X.TOPOLOGY.get(method)
            want = K.spatial_to_count(x, y, K.keep_count(n, pct)) if method == "ss" else K.global_(x, y, pct, topology=topology)[0] if topology else K.incremental(x, y, pct)[0] if method == "is" else K.sliding(x, y, pct)[0]
            assert got[n] == want


def test_cells_in_one_plan_equal_a_plan_each(spark, sf_dir):
    settings = [{"fleet": f, "fpl": 10, "sigma": s, "step": t, "method": m, "pct": p} for f, s, t, m, p in (("all", 20, 1, "raw", 90), ("A", 50, 5, "raw", 90), ("A", 30, 5, "ss", 80), ("A", 30, 5, "gs", 90), ("B", 1, 1, "gs_strict", 60), ("B", 0, 1, "sws", 80), ("all", 20, 1, "is", 90))]
    got = X.metrics.rounded(X.cells(spark, sf_dir, settings)).collect()
    for i, s in enumerate(settings):
        want = X.metrics.rounded(X.cell(spark, sf_dir, **s)).collect()
        names = sorted(want[0].asDict())
        assert sorted(tuple(r[c] for c in names) for r in got if r.setting == i) == sorted(tuple(r[c] for c in names) for r in want)


@pytest.mark.parametrize("name", ["score_raw", "flagship_recover", "improvement_gs90", "exp_methods_b_1s", "exp_methods_b_5s", "exp_ratios_1s", "exp_ratios_5s", "exp_ratios_10s", "exp_ratios_15s"])
def test_no_fix_is_a_row(spark, sf_dir, name):
    """One pass over the trips for all settings, and no exchange, sort or Python worker per fix."""
    plan = Q.QUERIES[name](spark, sf_dir)._jdf.queryExecution().optimizedPlan().toString()
    assert "FlatMapGroupsInArrow" not in plan and "sequence(0, 9" not in plan and "sequence(0, 39" not in plan


def test_trips_are_exchanged_once(spark, sf_dir):
    """Scores are made where the trips' legs are, and part is not dealt out to meet the lattice."""
    plan = Q.QUERIES["score_raw"](spark, sf_dir)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 1 and "SortMergeJoin" not in plan


def test_odd_trips_score_as_in_frames(spark, sf_dir, tmp_path):
    """Trips of stops only, of holes only, without a user, and longer than the lattice is wide."""
    spark.read.parquet(f"{sf_dir}/part.parquet").write.parquet(f"{tmp_path}/part.parquet")
    rows = spark.range(260).selectExpr("explode(array(0, 1, 2, 3, null)) u", "id").selectExpr("id * 5 + coalesce(u, 4) event_id", "timestamp_seconds(id) ts", "cast(u as long) user_id", "case when u = 1 or id % 9 = 4 then 'error' when id % 7 = 3 then null else 'view' end event_type", "1.0 value", "case u when 2 then '{\"k\": 1}' else concat('{\"k\": ', id % 30, '}') end props")
    rows.where("event_id < 200 or user_id = 3").write.parquet(f"{tmp_path}/events.parquet")
    settings = [{"fleet": f, "fpl": 10, "sigma": 20, "step": 5, "method": m} for f in ("all", "A") for m in ("raw", "gs")]
    got = X.metrics.rounded(X.cells(spark, str(tmp_path), settings)).collect()
    for i, s in enumerate(settings):
        want = X.metrics.rounded(X.cell(spark, str(tmp_path), **s)).collect()
        names = sorted(want[0].asDict())
        assert sorted(tuple(r[c] for c in names) for r in got if r.setting == i) == sorted(tuple(r[c] for c in names) for r in want) != []


def test_paths_are_not_rows(spark, sf_dir):
    """For all settings, one exchange of the trips and one of the sums."""
    plan = Q.QUERIES["exp_methods_b_5s"](spark, sf_dir)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 2 and "Expand" not in plan


def test_moves_between_more_vertices_than_the_square_holds(spark, sf_dir, tmp_path):
    """Candidates so far off that two fixes meet over a thousand vertices, then few again."""
    spark.read.parquet(f"{sf_dir}/part.parquet").write.parquet(f"{tmp_path}/part.parquet")
    spark.range(3).selectExpr("id event_id", "timestamp_seconds(id) ts", "7L user_id", "'view' event_type", "1.0 value", "'{}' props").write.parquet(f"{tmp_path}/events.parquet")
    settings = [{"fleet": "B", "fpl": 10, "sigma": s, "step": 10, "method": "raw"} for s in (20, 560, 5)]
    got = X.metrics.rounded(X.cells(spark, str(tmp_path), settings)).collect()
    for i, s in enumerate(settings):
        want = X.metrics.rounded(X.cell(spark, str(tmp_path), **s)).collect()
        assert [r.asDict() for r in got if r.setting == i] == [{**r.asDict(), "setting": i} for r in want] != []


def _rows(df):
    return sorted(tuple(r[c] for c in sorted(df.columns)) for r in df.collect())


def _events(spark, sf_dir, path, users):
    """Events of users with moving legs, stops and holes; user 1 only stops."""
    spark.read.parquet(f"{sf_dir}/part.parquet").write.parquet(f"{path}/part.parquet")
    rows = spark.range(20 * len(users)).selectExpr(f"array({', '.join(map(str, users))})[id % {len(users)}] u", "id")
    rows.selectExpr("id event_id", "timestamp_seconds(id) ts", "cast(u as long) user_id", "case when u = 1 or id % 9 = 4 then 'error' else 'view' end event_type", "1.0 value", "concat('{\"k\": ', id % 30, '}') props").write.parquet(f"{path}/events.parquet")
    return str(path)


def test_match_work_counts_as_in_frames(spark, sf_dir, tmp_path, monkeypatch):
    """One pass over the trips for all intervals and methods; rows for a fleet without trips too."""
    plan = Q.QUERIES["exp_match_work"](spark, sf_dir)._jdf.queryExecution().executedPlan().toString()
    assert "FlatMapGroupsInArrow" not in plan and plan.count("Exchange hashpartitioning") == 1
    odd, none = _events(spark, sf_dir, tmp_path / "odd", (1, 3, 5)), _events(spark, sf_dir, tmp_path / "none", (1, 3))
    got = _rows(X.match_work(spark, odd, "B", (30,), (1, 30), 10))
    assert [r.asDict() for r in X.match_work(spark, none, "A", (5,), (1,), 10).collect()] == [{"sigma": 5.0, "step_s": 1, "method": m, "fixes": None, "candidates": None, "moves": None} for m in ("raw", "ss", "gs")]
    monkeypatch.setattr(X, "_native", lambda *_: False)
    assert len(got) == 6 and got == _rows(X.match_work(spark, odd, "B", (30,), (1, 30), 10))


def test_match_seconds_times_the_paths_of_the_frames(spark, sf_dir, monkeypatch):
    """What is timed runs in no Python worker and makes the rows of matching.recover."""
    seen, options = [], {"sigmas": (5,), "steps": (10,), "fpl": 10}
    monkeypatch.setattr(X.metrics, "timed", lambda df, **_: seen.append((df._jdf.queryExecution().executedPlan().toString(), _rows(df))) or 0.0)
    rows = X.match_seconds(spark, sf_dir, **options)
    assert [r["method"] for r in rows] == ["raw", "ss", "gs"] and not any("InArrow" in plan for plan, _ in seen)
    got = [found for _, found in seen]
    seen.clear()
    monkeypatch.setattr(X, "_native", lambda *_: False)
    assert X.match_seconds(spark, sf_dir, **options) == rows and got == [found for _, found in seen] and all(got)


def test_topologies_measure_as_in_frames(spark, sf_dir, tmp_path, monkeypatch):
    """Errors and kept shares from one pass over the trips, trips of stops included; no row for a fleet without trips."""
    plan = Q.QUERIES["exp_topologies"](spark, sf_dir)._jdf.queryExecution().executedPlan().toString()
    assert "FlatMapGroupsInArrow" not in plan and plan.count("Exchange hashpartitioning") == 2
    odd, none = _events(spark, sf_dir, tmp_path / "odd", (1, 3)), _events(spark, sf_dir, tmp_path / "none", (1, 5))
    got = _rows(X.topologies(spark, odd, "B", (30,), (5,), 10))
    assert X.topologies(spark, none, "A", (30,), (5,), 10).collect() == []
    monkeypatch.setattr(X, "_native", lambda *_: False)
    assert len(got) == 4 and got == _rows(X.topologies(spark, odd, "B", (30,), (5,), 10))
