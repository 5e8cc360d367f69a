import random

import numpy as np

from tracekit.llm.ngram_join import PART_GRAMS, Forest, classes, join_local, keep_one


def shingles(t):
    low = bytes(range(65)) + bytes(range(97, 123)) + bytes(range(91, 256))
    w = (t or "").encode().translate(low).split()
    return frozenset(zip(*(w[i:] for i in range(5)))) if len(w) >= 5 else frozenset([tuple(w)] if w else [])


def brute(rows):
    sets = [(i, shingles(t)) for i, t in rows]
    up = {i: i for i, _ in rows}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, (i, s) in enumerate(sets):
        for j, t in sets[:a]:
            if s and t and 100 * len(s & t) >= 75 * len(s | t) and find(i) != find(j):
                up[max(find(i), find(j))] = min(find(i), find(j))
    return sorted((i, len(s), find(i)) for i, s in sets)


def made(seed, n=200):
    r = random.Random(seed)
    words = [f"w{i}" for i in range(60)] + ["The", "OF", "é"]
    common = [r.choice(words) for _ in range(30)]
    base = [[r.choice(words) for _ in range(r.choice([3, 6, 20, 60, 150]))] for _ in range(25)]
    rows = []
    for i in range(n):
        w = list(r.choice(base))
        for _ in range(r.choice([0, 0, 1, 1, 2, 4])):
            w[r.randrange(len(w))] = r.choice(words)
        if r.random() < 0.3:
            w += common
        rows.append((i * 3 % 601, " ".join(w).upper() if r.random() < 0.2 else "  ".join(w)))
    return rows + [(1000, None), (1001, ""), (1002, " \t"), (1003, "a"), (1004, "A"), (1005, "a b c d e"), (1006, "a b c d")]


def test_matches_brute_force(spark):
    """Shards of one part, and of nearly a set each."""
    for seed, part in ((1, PART_GRAMS), (3, 300)):
        rows = made(seed)
        df = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
        assert sorted(map(tuple, classes(df, n_blocks=5, part_grams=part).collect())) == brute(rows)


def test_trie_join_equals_all_pairs():
    r = random.Random(5)
    for trial in range(60):
        base = [sorted(r.sample(range(80), r.randint(1, 30))) for _ in range(4)]
        rows = []
        for i in range(40):
            s = set(r.choice(base)) ^ set(r.sample(range(80), r.choice([0, 1, 2, 5])))
            if s:
                rows.append((i, len(s) + r.choice([0, 0, 2]), sorted(s), i % 5 if trial % 3 == 2 else i, trial % 3 == 0 or i % 2 == 0, trial % 3 == 0 or i % 2 == 1))
        got, want = Forest(), Forest()
        for cls in {x[3] for x in rows}:
            same = [x[0] for x in rows if x[3] == cls]
            for f in (got, want):
                [f.join(same[0], x) for x in same]
        columns = [np.array(c) for c in zip(*((x[0], x[1], x[3]) for x in rows))]
        links = join_local(*columns, [np.array(x[2], np.uint64) for x in rows], np.array([x[4] for x in rows]), np.array([x[5] for x in rows]), 75)
        for x, y in links:
            got.join(x, y)
        for a in rows:
            for b in rows:
                inter = len(set(a[2]) & set(b[2]))
                if a[0] != b[0] and a[4] and b[5] and 100 * inter >= 75 * (a[1] + b[1] - inter):
                    want.join(a[0], b[0])
        assert [got.find(x[0]) for x in rows] == [want.find(x[0]) for x in rows]


def test_edge_cases(spark):
    assert classes(spark.createDataFrame([], "doc_id long, text string")).count() == 0
    rows = [(5, "a b c d e f g", 1), (5, "a b c d e f g", 1), (3, "x y z", 2), (3, "p q r s t u", 2), (None, "a b c d e f g", 3), (None, None, 3), (9, "x y z", 1)]
    df = spark.createDataFrame(rows, "doc_id long, text string, pid int")
    got = sorted(map(tuple, classes(df, n_blocks=3).collect()), key=repr)
    assert got == sorted([(5, 3, 5), (5, 3, 5), (3, 1, 3), (3, 2, 3), (None, 3, 5), (None, 0, None), (9, 1, 3)], key=repr)
    assert sorted((r.doc_id for r in keep_one(df).collect()), key=repr) == [3, 5, None, None]
    rows = [(5, "b text of some seven words here", 2), (5, "a text of some seven words here", 9), (5, "a text of some seven words here", 1)]
    for n in (1, 3):
        kept = keep_one(spark.createDataFrame(rows, "doc_id long, text string, rest int").repartition(n), n_blocks=2).collect()
        assert [tuple(r) for r in kept] == [(5, "a text of some seven words here", 1)]
    assert keep_one(df.limit(0)).count() == 0
