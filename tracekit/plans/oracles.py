"""DuckDB SQL for the registered queries, written on its own from the fixture recipes (no code shared with the plans)."""

_BASE = """
part0 as (select p_partkey, p_size::bigint as size from part),
vertices as (select v, (v % 144) * 100000 + (7 * size % 50 - 25) * 1000 as x_mm, (v // 144) * 100000 + (size - 25) * 1000 as y_mm
    from (select range as v from range(20736)) join part0 on p_partkey = v % (select count(*) from part)),
ways as (select * from (values (0, 0, 1), (1, 1, 0), (2, 0, -1), (3, -1, 0)) w(d, di, dj)),
edges as (select 4 * a.v + d as edge_id, a.v as v_from, b.v as v_to, a.x_mm as ax, a.y_mm as ay, b.x_mm as bx, b.y_mm as by_,
        sqrt((b.x_mm - a.x_mm)::double * (b.x_mm - a.x_mm)::double + (b.y_mm - a.y_mm)::double * (b.y_mm - a.y_mm)::double) / 1000.0::double as len_m
    from vertices a, ways join vertices b on b.v = (a.v // 144 + di) * 144 + a.v % 144 + dj
    where a.v // 144 + di between 0 and 143 and a.v % 144 + dj between 0 and 143),
legs0 as (select user_id as traj_id, event_id, ts, event_type = 'error' as is_stop, json_extract_string(props, '$.k')::int as k,
        row_number() over (partition by user_id order by ts, event_id) - 1 as legno from events),
legs1 as (select *, ((traj_id * 40503 + (legno // 3) * 7919 * (traj_id % 61 + 3)) // 8) % 2 = 0 as to_right from legs0),
legs2 as (select *, 7 * traj_id % 32 + coalesce(sum((not is_stop and to_right)::int) over w, 0) as j, 13 * traj_id % 32 + coalesce(sum((not is_stop and not to_right)::int) over w, 0) as i
    from legs1 window w as (partition by traj_id order by legno rows between unbounded preceding and 1 preceding)),
legs as (select traj_id, legno, event_id, ts, k, is_stop, (i * 144 + j)::bigint as v_from, (i * 144 + j + case when is_stop then 0 when to_right then 1 else 144 end)::bigint as v_to from legs2),
truth as (select traj_id, (row_number() over (partition by traj_id order by legno) - 1)::int as pos, 4 * v_from + case when v_to = v_from + 1 then 0 else 1 end as edge_id from legs where not is_stop),
clean as (select traj_id, legno * 10 + s as seq, (a.x_mm * (10 - s) + b.x_mm * s) // 10 as x_mm, (a.y_mm * (10 - s) + b.y_mm * s) // 10 as y_mm, legno, is_stop, k
    from legs join vertices a on a.v = v_from join vertices b on b.v = v_to, (select range as s from range(10))),
noise as (select *, md5(concat_ws(':', '42', traj_id, seq)) as m from clean),
polar as (select *, 20.0::double * sqrt(-2.0::double * ln((('0x' || substr(m, 1, 8))::bigint::double + 0.5::double) / 4294967296.0::double)) * cos(2::double * pi() * ((('0x' || substr(m, 9, 8))::bigint::double + 0.5::double) / 4294967296.0::double)) as r,
        2::double * pi() * ((('0x' || substr(m, 17, 8))::bigint::double + 0.5::double) / 4294967296.0::double) as theta from noise),
fixes as (select traj_id, seq, seq::double as t_s, x_mm + round(1000.0::double * r * cos(theta))::bigint as x_mm, y_mm + round(1000.0::double * r * sin(theta))::bigint as y_mm, legno, is_stop, k from polar)
"""
_TRI = """
tri as (select traj_id, seq, lag(x_mm) over w as ax, lag(y_mm) over w as ay, x_mm as bx, y_mm as by_, lead(x_mm) over w as cx, lead(y_mm) over w as cy from fixes window w as (partition by traj_id order by seq)),
geo as (select traj_id, seq, (bx - ax) * (cy - ay) - (by_ - ay) * (cx - ax) as twice,
    sqrt((bx - ax)::double * (bx - ax)::double + (by_ - ay)::double * (by_ - ay)::double) / 1000.0::double as s1,
    sqrt((cx - bx)::double * (cx - bx)::double + (cy - by_)::double * (cy - by_)::double) / 1000.0::double as s2,
    sqrt((cx - ax)::double * (cx - ax)::double + (cy - ay)::double * (cy - ay)::double) / 1000.0::double as base,
    abs(atan2(((bx - ax) * (cy - by_) - (by_ - ay) * (cx - bx))::double, ((bx - ax) * (cx - bx) + (by_ - ay) * (cy - by_))::double)) as alpha from tri)
"""
_WEIGHTS = {
    "angular": "s1 * s2 * alpha * alpha * alpha", "area": "abs(twice) / 2.0::double", "norm_linear": "case when s1 + s2 > 0 then s1 * s2 * alpha / (s1 + s2) when s1 is not null and s2 is not null then 0 end",
    "height": "case when base > 0 then abs(twice) / (base * 1e6::double) when base = 0 then s1 end", "length_biased": "case when s1 + s2 > 0 then s1 * s2 / (s1 + s2) when s1 is not null and s2 is not null then 0 end",
}


def _gap(i: int) -> str:
    fn = f"lag(%s, {-i}) over w" if i < 0 else f"lead(%s, {i}) over w"
    x, y = fn % "x_mm", fn % "y_mm"
    return f"sqrt(({x} - x_mm)::double * ({x} - x_mm)::double + ({y} - y_mm)::double * ({y} - y_mm)::double) / 1000.0::double"


def _mean(names) -> str:
    n = " + ".join(f"({x} is not null)::int" for x in names)
    return f"case when {n} > 0 then ({' + '.join(f'coalesce({x}, 0::double)' for x in names)}) / ({n}) end"


def _reliability(source: str = "fixes", k: int = 4) -> str:
    offs = [i for i in range(-(k // 2), k // 2 + 1) if i]
    d = [f"d{n}" for n in range(len(offs))]
    at = {i: (f"lag(%s, {-i}) over w" if i < 0 else f"lead(%s, {i}) over w") for i in offs}
    around = lambda m: ", ".join(f"{at[i] % m} as {m[0]}{n}" for n, i in enumerate(offs))
    return f"""
gap as (select *, {', '.join(f'{_gap(i)} as {n}' for i, n in zip(offs, d))}, abs(t_s - lag(t_s) over w) as dt, {_gap(-1)} as back from {source} window w as (partition by traj_id order by seq)),
meas as (select *, 1.0::double / greatest({_mean(d)}, 1e-3::double) as density, case when dt > 0 then back / dt end as speed from gap),
near as (select *, {around('density').replace(' as d', ' as nd')}, {around('speed').replace(' as s', ' as ns')} from meas window w as (partition by traj_id order by seq)),
rel as (select *, 1.0::double / greatest(abs(density - ({_mean([f'nd{n}' for n in range(len(offs))])})), 1e-9::double) as w_density,
    case when speed is not null and {' + '.join(f'(ns{n} is not null)::int' for n in range(len(offs)))} > 0 then 1.0::double / greatest(abs(speed - ({_mean([f'ns{n}' for n in range(len(offs))])})), 1e-9::double) end as w_speed from near)"""


_BOTH = f"select traj_id, seq, {_WEIGHTS['area']} / 1e6::double as wg, coalesce(w_density, 1) * coalesce(w_speed, 1) as wr from geo join rel using (traj_id, seq) where twice is not null"


def _keep(n: str, pct: int) -> str:
    return f"greatest(2, ({n}) * {100 - pct} // 100)"


_AREA = "abs((q[i].x - q[i-1].x) * (q[i+1].y - q[i-1].y) - (q[i].y - q[i-1].y) * (q[i+1].x - q[i-1].x))"


def _legs(i: str) -> tuple[str, str]:
    far = lambda a, b: f"sqrt((q[{b}].x - q[{a}].x)::double * (q[{b}].x - q[{a}].x)::double + (q[{b}].y - q[{a}].y)::double * (q[{b}].y - q[{a}].y)::double) / 1000.0::double"
    return far(f"{i}-1", i), far(i, f"{i}+1")


_S1, _S2 = _legs("i")
_TURN = "abs(atan2(((q[i].x - q[i-1].x) * (q[i+1].y - q[i].y) - (q[i].y - q[i-1].y) * (q[i+1].x - q[i].x))::double, ((q[i].x - q[i-1].x) * (q[i+1].x - q[i].x) + (q[i].y - q[i-1].y) * (q[i+1].y - q[i].y))::double))"
_LISTED = {
    "area": _AREA, "angular": f"({_S1}) * ({_S2}) * {_TURN} * {_TURN} * {_TURN}",
    "norm_linear": f"case when ({_S1}) + ({_S2}) > 0 then ({_S1}) * ({_S2}) * {_TURN} / (({_S1}) + ({_S2})) else 0::double end",
}


def _online(pct: int, window: int | None, weight: str = _AREA, source: str = "fixes", extra: str = "") -> str:
    """Fixes kept by growing-window (window None) or sliding-window thinning, one recursion step per arrival."""
    lo = "2" if window is None else f"greatest(2, len(q) - {window - 1})"
    return f"""
trips as (select traj_id, list({{'s': seq, 'x': x_mm, 'y': y_mm{extra}}} order by seq) as p, count(*) as n_all from {source} group by traj_id),
run as (select traj_id, p, n_all, 2::bigint as n, p[1:2] as k from trips
    union all
    select traj_id, p, n_all, n, case when drop_at is null then q else list_concat(q[1 : drop_at - 1], q[drop_at + 1 :]) end as k from (
        select *, case when len(q) > {_keep('n', pct)} then list_min(list_transform(range({lo}, len(q)), lambda i: {{'w': {weight}, 'i': i}})).i end as drop_at
        from (select traj_id, p, n_all, n + 1 as n, list_append(k, p[n + 1]) as q from run where n < n_all))),
kept as (select traj_id, unnest(k) as f from run where n = n_all or (n = 2 and n_all < 2))"""


_IRREGULAR = "irregular as (select traj_id, legno as seq, epoch_us(ts)::double / 1e6::double as t_s, x_mm, y_mm from legs join vertices on v = v_from)"
_BASE_LEG = "sqrt((q[i+1].x - q[i-1].x)::double * (q[i+1].x - q[i-1].x)::double + (q[i+1].y - q[i-1].y)::double * (q[i+1].y - q[i-1].y)::double) / 1000.0::double"
_HEIGHT = f"case when {_BASE_LEG} > 0 then {_AREA} / (({_BASE_LEG}) * 1e6::double) else {_S1} end"
_LOG = "select traj_id, step::int as step, gone::int as dropped_node, n::int as arrivals from run where gone is not null"


def _arrivals(window: int | None, capacity: int = 4) -> str:
    """What growing-window (window None) or sliding-window thinning to a capacity drops, one recursion step per arrival."""
    lo = "2" if window is None else f"greatest(2, len(q) - {window - 1})"
    return f"""
trips as (select traj_id, list({{'s': seq, 'x': x_mm, 'y': y_mm}} order by seq) as p, count(*) as n_all from irregular group by traj_id),
run as (select traj_id, p, n_all, 2::bigint as n, p[1:2] as k, null::bigint as gone, 0::bigint as step from trips
    union all
    select traj_id, p, n_all, n, case when drop_at is null then q else list_concat(q[1 : drop_at - 1], q[drop_at + 1 :]) end as k, q[drop_at].s as gone, step + (drop_at is not null)::bigint as step from (
        select *, case when len(q) > {capacity} then list_min(list_transform(range({lo}, len(q)), lambda i: {{'w': {_HEIGHT}, 'i': i}})).i end as drop_at
        from (select traj_id, p, n_all, step, n + 1 as n, list_append(k, p[n + 1]) as q from run where n < n_all)))"""


def _offline(pct: int, weight: str = _AREA, source: str = "fixes", n: str = "") -> str:
    """Fixes kept by global thinning without a look at crossings, one recursion step per removal."""
    return f"""
trips{n} as (select traj_id, list({{'s': seq, 'x': x_mm, 'y': y_mm}} order by seq) as q, count(*) as n_all from {source} group by traj_id),
run{n} as (select traj_id, n_all, q from trips{n}
    union all
    select traj_id, n_all, list_concat(q[1 : cut_at - 1], q[cut_at + 1 :]) as q from (
        select *, list_min(list_transform(range(2, len(q)), lambda i: {{'w': {weight}, 'i': i}})).i as cut_at from run{n} where len(q) > {_keep('n_all', pct)})),
kept{n} as (select traj_id, unnest(q) as f from run{n} where len(q) <= {_keep('n_all', pct)})"""


_CAND = """
spread as (select *, unnest(range((floor((least(ax, bx) - 60000) / 250000))::bigint, (floor((greatest(ax, bx) + 60000) / 250000))::bigint + 1)) as cx from edges),
cells as (select *, unnest(range((floor((least(ay, by_) - 60000) / 250000))::bigint, (floor((greatest(ay, by_) + 60000) / 250000))::bigint + 1)) as cy from spread),
near as (select traj_id, seq, edge_id, x_mm::double as px, y_mm::double as py, ax::double as ax, ay::double as ay, (bx - ax)::double as dx, (by_ - ay)::double as dy
    from fixes join cells on floor(x_mm / 250000)::bigint = cx and floor(y_mm / 250000)::bigint = cy),
foot as (select *, greatest(0::double, least(1::double, ((px - ax) * dx + (py - ay) * dy) / (dx * dx + dy * dy))) as t from near),
cand as (select traj_id, seq, edge_id, t * sqrt(dx * dx + dy * dy) / 1000.0::double as offset_m, sqrt((px - (ax + t * dx)) * (px - (ax + t * dx)) + (py - (ay + t * dy)) * (py - (ay + t * dy))) / 1000.0::double as dist_m from foot),
close as (select * from cand where dist_m <= 60)"""

_NEAREST = _CAND + """,
best as (select traj_id, seq, min({'d': round(dist_m, 6), 'e': edge_id}) as b from close group by traj_id, seq)"""

_SCORE = """
pred as (select traj_id, pos, edge_id from truth where pos % 7 <> 0 union all select traj_id, pos, 4 * e.v_to + (t.edge_id + 2) % 4 from truth t join edges e using (edge_id) where pos % 11 = 0),
ct as (select traj_id, edge_id, count(*) as n_true from truth group by all),
cp as (select traj_id, edge_id, count(*) as n_pred from {pred} group by all),
both_ as (select coalesce(ct.traj_id, cp.traj_id) as traj_id, coalesce(n_true, 0) as n_true, coalesce(n_pred, 0) as n_pred, round(len_m * 1000)::bigint as mm
    from ct full join cp on ct.traj_id = cp.traj_id and ct.edge_id = cp.edge_id join edges e on e.edge_id = coalesce(ct.edge_id, cp.edge_id)),
sums as (select traj_id, sum(n_true * mm)::double / 1000.0::double as len_true, sum(n_pred * mm)::double / 1000.0::double as len_pred, sum(least(n_true, n_pred) * mm)::double / 1000.0::double as len_hit from both_ group by traj_id),
pr as (select *, case when len_pred > 0 then len_hit / len_pred else 0 end as precision, case when len_true > 0 then len_hit / len_true else 0 end as recall from sums),
f1s as (select *, case when precision + recall > 0 then 2 * precision * recall / (precision + recall) else 0 end as f1 from pr),
score as (select traj_id, len_true, len_pred, len_hit, precision, recall, f1, 1 - f1 as error_rate, len_true - len_hit as d_minus, len_pred - len_hit as d_plus, (len_true - len_hit + (len_pred - len_hit)) / len_true as hmm_error from f1s)"""
_SCORE_COLS = "traj_id, " + ", ".join(f"round({c}, 6) as {c}" for c in ("len_true", "len_pred", "len_hit", "precision", "recall", "f1", "error_rate", "d_minus", "d_plus", "hmm_error"))


def _q(body: str, *parts: str, recursive: bool = False) -> str:
    return f"with {'recursive ' if recursive else ''}{','.join([_BASE, *parts])}\n{body}"


_EVENTS = "(select event_id, ts, user_id, event_type, value from events)"
ORACLE_SQL = {
    "lattice_vertices": _q("select v, x_mm, y_mm from vertices"),
    "lattice_edges": _q("select edge_id, v_from, v_to, round(len_m, 6) as len_m from edges"),
    "truth_path": _q("select traj_id, pos, edge_id from truth"),
    "noisy_fixes_s20": _q("select traj_id, seq, x_mm, y_mm from fixes"),
    "raw_trace": _q("select traj_id, seq from fixes"),
    "truth_wkt": _q("select traj_id, 'LINESTRING (' || string_agg(printf('%.3f %.3f', ax / 1000.0::double, ay / 1000.0::double), ', ' order by pos) || ')' as wkt from truth join edges using (edge_id) group by traj_id"),
    "resample_5s": _q("select traj_id, seq, x_mm, y_mm from fixes where seq % 5 = 0"),
    "fix_profile": _q("""select traj_id, count(*) as n_fixes, round(max(t_s) - min(t_s), 6) as duration_s, round((max(x_mm) - min(x_mm)) / 1e6::double, 6) as width_km, round((max(y_mm) - min(y_mm)) / 1e6::double, 6) as height_km,
        round(median(step), 6) as median_step_s, coalesce(sum((step > 5)::int), 0)::bigint as n_gaps from (select *, t_s - lag(t_s) over (partition by traj_id order by seq) as step from fixes where k >= 5) group by traj_id"""),
    "trip_split_gap": _q("""select traj_id, trip_id, count(*) as n_fixes, min(seq) as first_seq from (select *, (sum(coalesce((step > 5)::int, 0)) over (partition by traj_id order by seq))::int as trip_id
        from (select *, t_s - lag(t_s) over (partition by traj_id order by seq) as step from fixes where k >= 5)) group by all"""),
    **{f"w_{n}": _q(f"select traj_id, seq, round({e}, 6) as w from geo", _TRI) for n, e in _WEIGHTS.items()},
    "density_k4": _q("select traj_id, seq, round(density, 9) as density from rel", _reliability()),
    "speed_k1": _q("select traj_id, seq, round(speed, 6) as speed from rel", _reliability()),
    "reliability_k4": _q("select traj_id, seq, round(w_density, 3) as w_density, round(w_speed, 3) as w_speed, round(coalesce(w_density, 1) * coalesce(w_speed, 1), 3) as w_rel from rel", _reliability()),
    "reliability_density_only": _q("select traj_id, seq, round(coalesce(w_density, 1), 3) as w_rel from rel", _reliability()),
    "reliability_speed_only": _q("select traj_id, seq, round(coalesce(w_speed, 1), 3) as w_rel from rel", _reliability()),
    "combined_weight": _q(f"select traj_id, seq, round({_WEIGHTS['area']} / 1e6 * (coalesce(w_density, 1) * coalesce(w_speed, 1)), 1) as w from geo join rel using (traj_id, seq)", _TRI, _reliability()),
    "topk_lowest_weight": _q(f"select traj_id, seq, round(w, 6) as w, rank from (select *, row_number() over (partition by traj_id order by w, seq) as rank from (select traj_id, seq, {_WEIGHTS['area']} as w from geo where twice is not null)) where rank <= 5", _TRI),
    "rel_worked_example": _q("select traj_id, seq, round(density, 9) as density, round(speed, 9) as speed, round(w_density, 3) as w_density, round(w_speed, 3) as w_speed from rel", _IRREGULAR, _reliability("irregular")),
    "thin_incremental_area_80": _q("select traj_id, f.s as seq from kept", _online(80, None), recursive=True),
    "thin_sliding_k3": _q("select traj_id, f.s as seq from kept", _online(80, 3), recursive=True),
    "thin_sliding_k16_80": _q("select traj_id, f.s as seq from kept", _online(80, 16), recursive=True),
    "thin_sliding_fold_k16_90": _q("select traj_id, f.s as seq from kept", _online(90, 16), recursive=True),
    "stream_thin_parity": _q("select traj_id, f.s as seq from kept", _online(80, 16), recursive=True),
    "stop_survival": _q("select is_stop, count(*) as n_in, count(k.traj_id) as n_kept, round(count(k.traj_id) / count(*), 6) as kept_share from fixes left join (select traj_id, f.s as seq from kept) k using (traj_id, seq) group by is_stop", _online(80, 16), recursive=True),
    "kept_vs_dropped_anti": _q("select traj_id, seq from fixes where (traj_id, seq) not in (select (traj_id, f.s) from kept)", _online(80, 16), recursive=True),
    "thin_global_off_80": _q("select traj_id, f.s as seq from kept", _offline(80), recursive=True),
    "fig3_trace": _q(_LOG, _IRREGULAR, _arrivals(None), recursive=True),
    "fig4_trace": _q(_LOG, _IRREGULAR, _arrivals(3), recursive=True),
    "spatial_sample_50m": _q("""select traj_id, seq from run where is_kept""", """
        numbered as (select traj_id, seq, x_mm, y_mm, row_number() over (partition by traj_id order by seq) as r from fixes),
        run as (select traj_id, seq, r, x_mm as kx, y_mm as ky, true as is_kept from numbered where r = 1
            union all
            select n.traj_id, n.seq, n.r, case when far then n.x_mm else kx end, case when far then n.y_mm else ky end, far from
                (select n.*, run.kx, run.ky, (n.x_mm - kx) * (n.x_mm - kx) + (n.y_mm - ky) * (n.y_mm - ky) >= 2500000000 as far from run join numbered n on n.traj_id = run.traj_id and n.r = run.r + 1) n)""", recursive=True),
    "self_crossings": _q("""select a.traj_id, a.seq as i, b.seq as j from legs_ a join legs_ b on a.traj_id = b.traj_id and b.r > a.r + 1
        and least(a.ax, a.bx) <= greatest(b.ax, b.bx) and least(b.ax, b.bx) <= greatest(a.ax, a.bx) and least(a.ay, a.by_) <= greatest(b.ay, b.by_) and least(b.ay, b.by_) <= greatest(a.ay, a.by_)
        where (sign((a.bx - a.ax) * (b.ay - a.ay) - (a.by_ - a.ay) * (b.ax - a.ax)) * sign((a.bx - a.ax) * (b.by_ - a.ay) - (a.by_ - a.ay) * (b.bx - a.ax)) < 0
            and sign((b.bx - b.ax) * (a.ay - b.ay) - (b.by_ - b.ay) * (a.ax - b.ax)) * sign((b.bx - b.ax) * (a.by_ - b.ay) - (b.by_ - b.ay) * (a.bx - b.ax)) < 0)
        or ((a.bx - a.ax) * (b.ay - a.ay) = (a.by_ - a.ay) * (b.ax - a.ax) and (a.bx - a.ax) * (b.by_ - a.ay) = (a.by_ - a.ay) * (b.bx - a.ax)
            and (b.bx - b.ax) * (a.ay - b.ay) = (b.by_ - b.ay) * (a.ax - b.ax) and (b.bx - b.ax) * (a.by_ - b.ay) = (b.by_ - b.ay) * (a.bx - b.ax)
            and (a.ax, a.ay) <> (a.bx, a.by_) and (b.ax, b.ay) <> (b.bx, b.by_)
            and (greatest(least(a.ax, a.bx), least(b.ax, b.bx)) < least(greatest(a.ax, a.bx), greatest(b.ax, b.bx)) or greatest(least(a.ay, a.by_), least(b.ay, b.by_)) < least(greatest(a.ay, a.by_), greatest(b.ay, b.by_))))""",
        """legs_ as (select * from (select traj_id, seq, row_number() over w as r, x_mm as ax, y_mm as ay, lead(x_mm) over w as bx, lead(y_mm) over w as by_ from fixes window w as (partition by traj_id order by seq)) where bx is not null)"""),
    "candidates_r60": _q("select traj_id, seq, count(*) as n, sum(round(dist_m * 1000)::bigint)::bigint as dist_mm, sum(edge_id)::bigint as edge_sum from close group by traj_id, seq", _CAND),
    "match_nearest": _q("select traj_id, seq, b.e as edge_id, b.d as dist_m from best", _NEAREST),
    "dedupe_edges": _q("select traj_id, (row_number() over (partition by traj_id order by seq) - 1)::int as pos, edge_id from (select traj_id, seq, b.e as edge_id, lag(b.e) over (partition by traj_id order by seq) as before from best) where before is null or before <> edge_id", _NEAREST),
    "bounded_routes_400m": _q("select src, count(*) as n, sum(d)::bigint as dist_mm, sum(e)::bigint as edge_sum from (select src, dst, min({'d': d, 'e': e}).d as d, min({'d': d, 'e': e}).e as e from walk group by src, dst) group by src", """
        net as (select edge_id, v_from, v_to, round(len_m * 1000)::bigint as mm from edges),
        walk as (select v as src, v as dst, 0::bigint as d, -1::bigint as e from vertices union all select src, v_to, d + mm, edge_id from walk join net on dst = v_from where d + mm <= 400000)""", recursive=True),
    "score_identity": _q(f"select {_SCORE_COLS} from score", _SCORE.replace("{pred}", "truth")),
    "score_perturbed": _q(f"select {_SCORE_COLS} from score", _SCORE.replace("{pred}", "pred")),
    "score_rollup_region": _q("select r_name, n_name, count(*) as trips, round(sum(len_hit), 3) as len_hit, round(sum(len_true), 3) as len_true from score join customer on c_custkey = traj_id join nation on n_nationkey = c_nationkey join region on r_regionkey = n_regionkey group by rollup (r_name, n_name)", _SCORE.replace("{pred}", "pred")),
    "error_cube": _q("select fleet, r_name, count(*) as trips, round(avg(error_rate), 6) as error_rate from (select *, if(traj_id % 2 = 0, 'A', 'B') as fleet from score join customer on c_custkey = traj_id join nation on n_nationkey = c_nationkey join region on r_regionkey = n_regionkey) group by cube (fleet, r_name)", _SCORE.replace("{pred}", "pred")),
    "edge_multiset_intersect": _q("select traj_id, edge_id, count(*) as n from (select traj_id, edge_id from truth intersect all select traj_id, edge_id from pred) group by all", _SCORE.split("ct as")[0].rstrip().rstrip(",")),
    "asof_leg": """select e.event_id, e.user_id, p.event_id as purchase_id from events e asof left join
        (select user_id, ts, max(event_id) as event_id from events where event_type = 'purchase' group by all) p on e.user_id = p.user_id and e.ts >= p.ts""",
    "stream_tumbling": f"select time_bucket(interval 1 day, ts) as start_ts, event_type, count(*) as n from {_EVENTS} group by all",
    "stream_sliding": f"select w as start_ts, count(*) as n, sum(cents)::bigint as value_cents from (select unnest([time_bucket(interval 1 day, ts), time_bucket(interval 1 day, ts) - interval 1 day]) as w, round(value * 100)::bigint as cents from {_EVENTS}) group by w",
    "stream_session": f"select user_id, min(ts) as start_ts, max(ts) + interval 12 hour as end_ts, count(*) as n_fixes from (select *, sum(fresh) over (partition by user_id order by ts, event_id) as s from (select *, (coalesce(ts - lag(ts) over (partition by user_id order by ts, event_id) > interval 12 hour, true))::int as fresh from {_EVENTS})) group by user_id, s",
    "w_user": _q("select traj_id, seq, round(case when s1 is not null and s2 is not null then least(s1, s2) end, 6) as w from geo", _TRI),
    "combined_min": _q(f"select traj_id, seq, round(least(wg, wr), 7) as w from ({_BOTH})", _TRI, _reliability()),
    "combined_sum": _q(f"select traj_id, seq, round(0.5::double * wg + 0.5::double * wr, 3) as w from ({_BOTH})", _TRI, _reliability()),
    "combined_geometric": _q(f"select traj_id, seq, round(pow(wg, 0.5::double) * pow(wr, 0.5::double), 4) as w from ({_BOTH})", _TRI, _reliability()),
    "combined_rank_sum": _q(f"select traj_id, seq, round(0.5::double * percent_rank() over (partition by traj_id order by wg) + 0.5::double * percent_rank() over (partition by traj_id order by wr), 6) as w from ({_BOTH})", _TRI, _reliability()),
    "thin_incremental_reliable": _q("select traj_id, f.s as seq from kept", _reliability(), _online(80, None, f"({_LISTED['norm_linear']}) * q[i].r", "rel", ", 'r': coalesce(w_density, 1) * coalesce(w_speed, 1)"), recursive=True),
    "fig1_87_to_8": _q("select k.traj_id, k.f.s as seq, is_stop from kept k join fixes on fixes.traj_id = k.traj_id and seq = k.f.s", _offline(90, _AREA, "(select * from fixes where seq < 87)"), recursive=True),
    "weights_308_15": _q(" union all ".join(f"select '{n}' as weight, traj_id, f.s as seq from kept_{n}" for n in _LISTED), *(_offline(95, w, "(select * from fixes where seq < 308)", f"_{n}") for n, w in _LISTED.items()), recursive=True),
    "move_scores": _q("""select traj_id, seq, round(-0.5::double * pow(d / 20.0::double, 2), 4) + 0.0::double as emission, round(route, 4) as route_m, round(-abs(route - straight) / 10.0::double, 4) + 0.0::double as transition from (
        select *, case when edge_id = e0 and o >= o0 then o - o0 else l0 - o0 + apart + o end as route, sqrt((x_mm - x0)::double * (x_mm - x0)::double + (y_mm - y0)::double * (y_mm - y0)::double) / 1000.0::double as straight
        from steps left join (select src, dst, min(d) / 1000.0::double as apart from walk group by src, dst) r on src = t0 and dst = v_from)""", _NEAREST.replace("from fixes join cells", "from (select * from fixes where seq % 5 = 0) join cells").replace("min({'d': round(dist_m, 6), 'e': edge_id})", "min({'d': round(dist_m, 6), 'e': edge_id, 'o': offset_m})"), """
        steps as (select m.traj_id, m.seq, b.e as edge_id, b.o as o, b.d as d, x_mm, y_mm, v_from, lag(b.e) over w as e0, lag(b.o) over w as o0, lag(len_m) over w as l0, lag(v_to) over w as t0, lag(x_mm) over w as x0, lag(y_mm) over w as y0
            from best m join fixes using (traj_id, seq) join edges on edges.edge_id = b.e window w as (partition by m.traj_id order by m.seq)),
        net as (select edge_id, v_from, v_to, round(len_m * 1000)::bigint as mm from edges),
        walk as (select v as src, v as dst, 0::bigint as d from vertices union all select src, v_to, d + mm from walk join net on dst = v_from where d + mm <= 400000)""", recursive=True),
    "improvement_perturbed": _q("select traj_id, round(error_rate, 6) as error_before, 0.0::double as error_after, round(error_rate, 6) as gain, error_rate > 0 as improved from score", _SCORE.replace("{pred}", "pred")),
    "score_summary": _q("select count(*) as trips, round(avg(error_rate), 6) as error_rate, round(avg(hmm_error), 6) as hmm_error, round(1 - 2 * sum(len_hit) / (sum(len_true) + sum(len_pred)), 6) as micro_error_rate from score", _SCORE.replace("{pred}", "pred")),
    "score_as_set": _q(f"select {_SCORE_COLS} from score", _SCORE.replace("{pred}", "pred").replace("count(*) as n_true", "1 as n_true").replace("count(*) as n_pred", "1 as n_pred")),
    "compression_sliding_80": _q("select traj_id, n_in, n_kept, round(n_kept / n_in, 6) as kept_share from (select traj_id, count(*) as n_in from fixes group by traj_id) join (select traj_id, count(*) as n_kept from kept group by traj_id) using (traj_id)", _online(80, 16), recursive=True),
    "advised_ratio": _q("select traj_id, round(median(step), 6) as median_step_s, case when round(median(step), 6) > 10 then 30 else 90 end as advised_pct from (select traj_id, t_s - lag(t_s) over (partition by traj_id order by seq) as step from fixes) group by traj_id"),
    "resample_first_daily": _q("select traj_id, min(legno) as seq from legs group by traj_id, floor(epoch(ts) / 86400)"),
    "filtered_fixes": _q("select traj_id, seq from fixes where traj_id in (select unnest(range(1, 100, 3))) and seq >= 60 and seq < 300 and x_mm between 500000 and 3000000 and y_mm between 500000 and 3000000"),
    "capped_trips": _q("select traj_id, part_id::int as part_id, count(*) as n, min(seq) as first_seq from (select traj_id, seq, unnest(case when r % 99 = 0 and r > 0 then [r // 99 - 1, r // 99] else [r // 99] end) as part_id from (select *, row_number() over (partition by traj_id order by seq) - 1 as r from fixes)) group by traj_id, part_id"),
    "broken_links": _q("""select traj_id, pos from (select p.traj_id, pos, v_to, lead(v_from) over (partition by p.traj_id order by pos) as next_from from gapped p join edges using (edge_id)) where next_from is not null and next_from <> v_to""", _SCORE.split("ct as")[0].rstrip().rstrip(",").replace("{pred}", "pred"), "gapped as (select * from pred where not (pos % 11 = 0 and edge_id <> (select t.edge_id from truth t where t.traj_id = pred.traj_id and t.pos = pred.pos)))"),
    "error_grouping_sets": _q("select r_name, n_name, (grouping(r_name) * 2 + grouping(n_name))::int as level, count(*) as trips, round(avg(error_rate), 6) as error_rate from score join customer on c_custkey = traj_id join nation on n_nationkey = c_nationkey join region on r_regionkey = n_regionkey group by grouping sets ((r_name, n_name), (r_name), ())", _SCORE.replace("{pred}", "pred")),
    "error_percentiles": _q("select r_name, round(min(error_rate), 6) as least, round(quantile_cont(error_rate, 0.25), 6) as p25, round(quantile_cont(error_rate, 0.5), 6) as p50, round(quantile_cont(error_rate, 0.75), 6) as p75, round(max(error_rate), 6) as most from score join customer on c_custkey = traj_id join nation on n_nationkey = c_nationkey join region on r_regionkey = n_regionkey group by r_name", _SCORE.replace("{pred}", "pred")),
    "edge_multiset_except": _q("select traj_id, edge_id, count(*) as n from (select traj_id, edge_id from truth except all select traj_id, edge_id from pred) group by all", _SCORE.split("ct as")[0].rstrip().rstrip(",")),
    "edge_set_intersect": _q("select edge_id from truth intersect select edge_id from pred", _SCORE.split("ct as")[0].rstrip().rstrip(",")),
    "truth_json": _q("""select traj_id, '{"traj_id":' || traj_id || ',"edges":[' || string_agg(edge_id::varchar, ',' order by pos) || ']}' as json from truth group by traj_id"""),
    "path_length_udf": _q("select traj_id, round(sum(len_m), 3) as len_m from truth join edges using (edge_id) group by traj_id"),
    "stop_interval_join": _q("select f.traj_id, seq, l.legno as stop_no from fixes f join legs l on l.traj_id = f.traj_id and l.is_stop and seq between l.legno * 10 and l.legno * 10 + 9"),
    "stream_first_seen": "select distinct user_id, event_type from events",
    "stream_static_join": "select event_id, c_custkey, c_nationkey from events join customer on c_custkey = user_id",
    "lineitem_curve_thin": "select l_suppkey as traj_id, count(*) as n_in, greatest(2, count(*) * 20 // 100)::bigint as n_kept from lineitem group by l_suppkey",
}
ORACLE_SQL["self_crossings_sweep"] = ORACLE_SQL["self_crossings"]
