import random

import pytest

from tracekit.functions import weights as W
from tracekit.operators import kernels as K

PLANE = [(0, 1), (10, 2), (20, 2), (30, 2), (40, 8), (50, 3), (60, 4)]


def walk(n, seed, scale=1000):
    r = random.Random(seed)
    x = y = 0
    out = []
    for _ in range(n):
        x, y = x + r.randint(-scale, 2 * scale), y + r.randint(-scale, scale)
        out.append((x, y))
    return [p[0] for p in out], [p[1] for p in out]


def rescan(x, y, pct, weight, lo_of, rel=None):
    """Reference: every weight anew at every step."""
    w, kept, log = W.scalar(weight), [], []
    for i in range(len(x)):
        kept.append(i)
        if i >= 2 and len(kept) > K.keep_count(i + 1, pct):
            def value(p):
                a, b, c = kept[p - 1], kept[p], kept[p + 1]
                return (w(x[a], y[a], x[b], y[b], x[c], y[c]) * (rel[b] if rel else 1), b)
            p = min(range(max(1, lo_of(len(kept))), len(kept) - 1), key=value)
            log.append((kept.pop(p), i + 1))
    return kept, log


def test_worked_example_of_growing_and_sliding_windows():
    x, y = [1000 * p[0] for p in PLANE[:6]], [1000 * p[1] for p in PLANE[:6]]
    assert [i + 1 for i, _ in K.incremental(x, y, weight="height", capacity=4)[1]] == [3, 2]
    assert [i + 1 for i, _ in K.sliding(x, y, window=3, weight="height", capacity=4)[1]] == [3, 4]


def test_ratio():
    assert K.keep_count(100, 70) == 30 and K.keep_count(87, 90) == 8 and K.keep_count(308, 95) == 15
    assert [K.keep_count(n, 80) for n in (5, 10, 15)] == [2, 2, 3] and K.keep_count(0, 90) == 2


@pytest.mark.parametrize("weight", W.names())
def test_equal_to_rescanning(weight):
    for seed in range(4):
        x, y = walk(120, seed)
        rel = [random.Random(seed + i).random() for i in range(120)]
        for r in (None, rel):
            kept, log = rescan(x, y, 70, weight, lambda n: 1, r)
            got = K.incremental(x, y, 70, weight, r)
            assert (got[0], got[1]) == (kept, log)
            for k in (3, 8):
                kept, log = rescan(x, y, 70, weight, lambda n, k=k: n - k, r)
                got = K.sliding(x, y, 70, k, weight, r)
                assert (got[0], got[1]) == (kept, log)
        assert K.sliding(x, y, 70, 1000, weight)[0] == K.incremental(x, y, 70, weight)[0]


def plain_global(x, y, pct, weight, topology, rel=None):
    """Reference: weights, crossings and vetoes anew at every step, from the definition."""
    w, n = W.scalar(weight), len(x)
    live, parked = list(range(n)), {}
    fixed = {f for i, j in naive_crossings(x, y) for f in (i, i + 1, j, j + 1)} if topology == "strict" else set()
    while len(live) > K.keep_count(n, pct):
        best = None
        for p in range(1, len(live) - 1):
            a, b, c = live[p - 1 : p + 2]
            if b in fixed or parked.get(b) == (a, c):
                continue
            v = (w(x[a], y[a], x[b], y[b], x[c], y[c]) * (rel[b] if rel else 1), b)
            if best is None or v < best[0]:
                best = (v, p)
        if best is None:
            break
        p = best[1]
        a, b, c = live[p - 1 : p + 2]
        far = [(live[q], live[q + 1]) for q in range(len(live) - 1) if q not in (p - 2, p - 1, p, p + 1)]
        beside = [(live[p + 1], live[p + 2])] if p + 2 < len(live) else []
        cut = lambda p, q, s, e: K.crosses(x[p], y[p], x[q], y[q], x[s], y[s], x[e], y[e])
        met = [(s, e) for s, e in far + beside if s != c and topology != "off" and cut(a, c, s, e)]
        if [1 for s, e in met if topology != "no_more" or not (cut(a, b, s, e) or cut(b, c, s, e))]:
            parked[b] = (a, c)  # waits until a neighbour goes
            continue
        live.pop(p)
    return live


def naive_crossings(x, y):
    n = len(x) - 1
    return [(i, j) for i in range(n) for j in range(i + 2, n) if K.crosses(x[i], y[i], x[i + 1], y[i + 1], x[j], y[j], x[j + 1], y[j + 1])]


def test_crossings_and_topology():
    assert K.self_crossings([0, 10, 10, 0], [0, 10, 0, 10]) == [(0, 2)]
    for seed in range(6):
        x, y = walk(90, seed, 3000)
        assert K.self_crossings(x, y) == naive_crossings(x, y)
        for topology in ("strict", "no_new", "no_more", "off"):
            kept, log, _ = K.global_(x, y, 60, "area", topology=topology)
            assert kept[0] == 0 and kept[-1] == 89 and len(kept) >= K.keep_count(90, 60)
            kx, ky = [x[i] for i in kept], [y[i] for i in kept]
            after = {tuple((kept[i], kept[i + 1])) + tuple((kept[j], kept[j + 1])) for i, j in naive_crossings(kx, ky)}
            before = {(i, i + 1, j, j + 1) for i, j in naive_crossings(x, y)}
            if topology == "off":
                assert len(kept) == K.keep_count(90, 60)
            if topology == "strict":
                assert len(after) == len(before)
            if topology != "off":
                assert len(after) <= len(before)


@pytest.mark.parametrize("topology", ["strict", "no_new", "no_more", "off"])
def test_global_equals_its_definition(topology):
    for seed in range(8):
        x, y = walk(70, seed, 3000)
        rel = [random.Random(seed + i).random() for i in range(70)]
        for weight in ("area", "norm_linear"):
            for r in (None, rel):
                assert K.global_(x, y, 70, weight, r, topology=topology)[0] == plain_global(x, y, 70, weight, topology, r)


def pairs_of(x, y, kept):
    """Crossings of the thinned trace, by the original legs that its segments bridge."""
    return [((kept[i], kept[i + 1]), (kept[j], kept[j + 1])) for i, j in naive_crossings([x[k] for k in kept], [y[k] for k in kept])]


def test_crossings_stay_the_same_ones():
    """Strict: exactly the old crossings.  No new: every crossing that is left was one, with ends unchanged."""
    for seed in range(8):
        x, y = walk(80, seed, 3000)
        before = {((i, i + 1), (j, j + 1)) for i, j in naive_crossings(x, y)}
        assert set(pairs_of(x, y, K.global_(x, y, 70, "area", topology="strict")[0])) == before
        assert set(pairs_of(x, y, K.global_(x, y, 70, "area", topology="no_new")[0])) <= before


def test_sweep_equals_all_pairs():
    for seed in range(10):
        x, y = walk(120, seed, 3000)
        assert K.sweep_crossings(x, y) == naive_crossings(x, y)
    flat = [0, 1000, 1000, 0, 0, 500, 2000], [0, 0, 0, 0, 0, 0, 0]
    assert K.sweep_crossings(*flat) == naive_crossings(*flat) and K.sweep_crossings([], []) == K.sweep_crossings([1], [1]) == []


def test_matched_sampling_keeps_the_count():
    for seed in range(6):
        x, y = walk(150, seed)
        for count in (2, 10, 40, 150):
            got = K.spatial_to_count(x, y, count)
            fits = [len(K.spatial(x, y, mm / 1000)) for mm in range(0, 4000, 7)]
            assert len(got) >= count and (len(got) == count or count not in fits)


def test_global_takes_the_least_weight():
    x, y = walk(60, 3)
    kept, log, _ = K.global_(x, y, 80, "area", topology="off")
    live, w = list(range(60)), W.scalar("area")
    while len(live) > K.keep_count(60, 80):
        p = min(range(1, len(live) - 1), key=lambda p: (w(x[live[p - 1]], y[live[p - 1]], x[live[p]], y[live[p]], x[live[p + 1]], y[live[p + 1]]), live[p]))
        live.pop(p)
    assert kept == live


def test_degenerate():
    for n in (0, 1, 2, 3):
        x = y = [0] * n
        for got in (K.incremental(x, y, 90)[0], K.sliding(x, y, 90, 3)[0], K.global_(x, y, 90)[0]):
            assert got[:1] == [0][:n] and len(got) == min(n, 2) if n < 3 else len(got) >= 2
    assert K.spatial([0, 0, 3000, 3000, 9000], [0] * 5, 3) == [0, 2, 4]
    assert len(K.spatial_to_count(*walk(200, 1), 20)) >= 20


def test_self_crossings_of_whole_lots(monkeypatch):
    """Pairs of legs are tested in lots, not leg by leg through the segment grid; coordinates beyond 64-bit products are."""
    r = random.Random(4)
    near = [[r.randint(0, 3000) for _ in range(200)] for _ in range(2)]
    far = [[v << 33 for v in c[:40]] for c in near]
    want = [K.sweep_crossings(*t) for t in (near, far)]
    assert [K.self_crossings(*t) for t in (near, far)] == want and all(want)
    monkeypatch.setattr(K, "SegmentGrid", None)
    assert K.self_crossings(*near) == want[0]
