import hashlib
import random

from tracekit.llm.substring import remove_repeats


def brute(rows, k=20):
    rows = sorted(enumerate(rows), key=lambda r: (r[1][0] is None, r[1][0] or 0, r[1][1] or ""))
    seen, out = set(), []
    for _, (i, t) in rows:
        w = (t or "").encode().split()
        gone = [False] * len(w)
        for s in range(len(w) - k + 1):
            x = tuple(w[s : s + k])
            if x in seen:
                gone[s : s + k] = [True] * k
            seen.add(x)
        kept = b" ".join(x for x, g in zip(w, gone) if not g)
        out.append((i, len(w), sum(gone), hashlib.sha256(kept).hexdigest()))
    return out


def made(n=150, seed=3):
    r = random.Random(seed)
    words = ["the", "of", "é", "and"] + [f"w{i}" for i in range(400)]
    passages = [[r.choice(words) for _ in range(r.choice([19, 20, 21, 45, 80]))] for _ in range(12)]
    rows = []
    for i in range(n):
        w = []
        for _ in range(r.randint(0, 6)):
            w += r.choice(passages)[r.choice([0, 0, 5]) :] if r.random() < 0.6 else [r.choice(words) for _ in range(r.randint(1, 40))]
        rows.append((i, r.choice([" ", "\n", "\t "]).join(w)))
    rows += [(n, rows[5][1]), (n + 1, None), (n + 2, ""), (n + 3, "tick " * 300), (7, rows[7][1]), (None, rows[9][1])]
    return rows


def check(spark, rows):
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    got = remove_repeats(df)
    assert sorted(map(repr, [tuple(r)[:4] for r in got.collect()])) == sorted(map(repr, brute(rows)))
    return got


def test_matches_brute_force(spark):
    rows = made()
    got = check(spark, rows)
    for r in got.collect():
        assert hashlib.sha256(b" ".join((r.kept_text or "").encode().split())).hexdigest() == r.kept_sha256
        assert all(f.words >= 20 for f in r.factors)
        assert bool(r.factors) == (r.n_removed > 0)


def test_factors_name_an_equal_source(spark):
    rows = [x for x in made(60, 9) if x[0] is not None and x[0] != 7]
    text = {i: (t or "").split() for i, t in rows}
    for r in remove_repeats(spark.createDataFrame(rows, "doc_id long, text string")).collect():
        for f in r.factors:
            assert text[r.doc_id][f.start : f.start + f.words] == text[f.source_id][f.source_start : f.source_start + f.words]


def test_parse_is_greedy_and_covers_by_factors(spark):
    """The longer of both matches is taken; factors run left to right, each reaching beyond the last; removal is theirs."""
    w = [f"t{i}" for i in range(300)]
    rows = [(1, " ".join(w[:60])), (2, " ".join(w[30:120])), (3, " ".join(w[:120])), (4, " ".join(w[:40] + ["x"] + w[41:90])), (5, "same " * 90)]
    rows += [x for x in made(40, 21) if x[0] is not None and x[0] > 10]
    text = {i: (t or "").split() for i, t in rows}
    for blocks in (1, 7):
        got = {x.doc_id: x for x in remove_repeats(spark.createDataFrame(rows, "doc_id long, text string"), n_blocks=blocks).collect()}
        for x in got.values():
            spans = [(f.start, f.start + f.words) for f in x.factors]
            assert all(a[0] < b[0] and a[1] < b[1] for a, b in zip(spans, spans[1:]))
            assert x.n_removed == len({k for a, b in spans for k in range(a, b)})
            for f in x.factors:
                assert text[x.doc_id][f.start : f.start + f.words] == text[f.source_id][f.source_start : f.source_start + f.words]
                assert (f.source_id, f.source_start) < (x.doc_id, f.start)
        assert [(f.start, f.words, f.source_id) for f in got[3].factors] == [(0, 60, 1), (41, 79, 2)]
        assert [(f.start, f.words) for f in got[5].factors] == [(1, 89)]


def test_empty_and_clashing_columns(spark):
    assert remove_repeats(spark.createDataFrame([], "doc_id long, text string")).count() == 0
    df = spark.createDataFrame([(1, "a b", 5, b"x", 0)], "doc_id long, text string, pid int, blob binary, bucket int")
    assert [tuple(r)[:3] for r in remove_repeats(df).collect()] == [(1, 2, 0)]
