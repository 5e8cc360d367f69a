import hashlib
import random
import re
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from tests.compare import compare
from tracekit.llm import chat, decontam, langid, licences, mixing, ordinal, quality_rules, toxicity
from tracekit.llm.queries import ORACLE_SQL

WORD = re.compile(rb"[^\x20\x09-\x0D]+")
EDGE = [(1, "a b c"), (1, "a b c"), (2, None), (3, ""), (None, "x y"), (4, " \n\t "), (5, "word " * 30_000)]
DDL = "doc_id long, text string"


@pytest.mark.parametrize("name", sorted(ORACLE_SQL))
def test_query_equals_sql(spark, name):
    assert ": equal" in compare(spark, name, "/root/testdata/sf0.001")


def edge_frame(spark, **extra):
    return spark.createDataFrame([(*r, "de", "s", 1, 2) for r in EDGE], DDL + ", lang string, source string, score int, pid int")


# toxicity ---------------------------------------------------------------------------------------------------------


def examples(n=400, seed=1):
    r = random.Random(seed)
    rows = []
    for i in range(n):
        bad = i % 5 == 0
        w = [r.choice(["the", "of", "tree", "house", "moves", "slowly"]) for _ in range(30)]
        if bad:
            w[3] = r.choice(["vilexa", "vilexo", "nastier"])
        rows.append((i, " ".join(w), int(bad)))
    return rows


def test_toxicity_learns_and_scores_everything(spark):
    rows = examples()
    docs = spark.createDataFrame([r[:2] for r in rows], DDL)
    labels = spark.createDataFrame([(r[0], 1, r[2]) for r in rows], "doc_id long, quality int, toxic int")
    model = toxicity.fit(docs, toxicity.training_rows(labels))
    got = {r.doc_id: r for r in toxicity.score(docs, model).collect()}
    assert sum(got[i].predicted == y for i, _, y in rows) >= 395
    edge = toxicity.score(edge_frame(spark), model).collect()
    assert len(edge) == len(EDGE) and all(0 <= r.score <= 1 and r.predicted == 0 for r in edge)
    assert toxicity.score(spark.createDataFrame([], DDL), model).count() == 0
    assert toxicity.score(docs, toxicity.fit(docs, labels.limit(0))).count() == 400


def test_block_max_search_is_exact():
    r = random.Random(2)
    made = []
    for i in range(700):
        v = {-1: 1.0} | {t: r.random() for t in r.sample(range(40), r.randint(0, 6))}
        size = sum(x * x for x in v.values()) ** 0.5
        made.append((i, tuple((t, round(x / size, 9)) for t, x in sorted(v.items())), int(r.random() < 0.3)))
    index = toxicity.BlockMaxIndex(made, block=16)
    for _, q, _ in made[:60]:
        i, s, n, y = index.nearest(q, 9)
        dots = sorted((sum(x * dict(v).get(t, 0) for t, x in q) for _, v, _ in made), reverse=True)
        assert abs(min(s) - dots[8]) < 1e-9 and n.sum() >= 9


# mixing -----------------------------------------------------------------------------------------------------------


def test_targets_fill_up():
    assert mixing.fair_targets([10, 10, 10], [5, 2, 1], 30) == [18.75, 7.5, 3.75]
    t = mixing.fair_targets([1, 100, 100], [5, 2, 1], 201)
    assert t[0] == 3 and abs(sum(t) - 201) < 1e-9 and t[1] == 132 and t[2] == 66
    assert mixing.fair_targets([], [], 0) == []


def test_mix_edges(spark):
    got = mixing.mix(edge_frame(spark)).collect()
    assert len(got) == len(EDGE) and all(0 <= r.taken <= 3 * r["size"] and (not r["size"] or r.taken % r["size"] == 0) for r in got)
    assert sum(r.taken for r in got) <= sum(r["size"] for r in got)
    assert mixing.mix(spark.createDataFrame([], DDL + ", source string")).count() == 0
    rows = [(i, "w " * (1 + i % 7), ["b", "a", None, "c"][i % 4 if i % 3 else 0]) for i in range(3000)]
    df = spark.createDataFrame(rows, DDL + ", source string")
    one, two = (sorted(map(repr, mixing.mix(df.repartition(n)).collect())) for n in (1, 7))
    assert one == two
    by = mixing.mix(df).join(df.select("doc_id", "source"), "doc_id").groupBy("source").agg(F.sum("taken").alias("t"), F.first("target").alias("g")).collect()
    assert all(abs(r.t - r.g) <= 8 for r in by)
    taken = mixing.mixed(df)
    assert taken.where("taken <> epochs * size or taken = 0").count() == 0
    assert sorted(r.taken for r in taken.collect()) == sorted(r.taken for r in mixing.mix(df).where("taken > 0").collect())


def test_sources_stay_in_spark_and_targets_agree(spark):
    r = random.Random(12)
    for n in (0, 1, 2, 57):
        names = [f"s{i:03d}é" if i % 5 else f"S{i:03d}" for i in range(n - 1)] + [None] * (n > 0)
        sizes = {k: r.choice([0, 1, 7, 300, 10_000]) for k in names}
        table = mixing.source_table(spark.createDataFrame(list(sizes.items()), "name string, source_size long").repartition(3)).orderBy("sid").collect()
        order = sorted(names, key=lambda x: (x is None, (x or "").encode("utf-32-be")))
        assert [x.name for x in table] == order and [x.sid for x in table] == list(range(n))
        want = mixing.fair_targets([sizes[k] for k in order], [mixing.WEIGHTS[i % 3] for i in range(n)], sum(sizes.values()))
        assert np.allclose([x.target for x in table], want, rtol=1e-12)


def test_mixed_follows_mix_row_for_row(spark):
    """Repeated rows, null ids and sources, and columns of the result's names."""
    rows = [(7, "a b c", "s", 1), (7, "a b c", "s", 2), (7, "a b c", "t", 3), (7, "d e", "s", 4), (None, "x y", None, 5), (None, "x y", None, 6), (8, None, "s", 7), (9, "", "t", 8)]
    df = spark.createDataFrame(rows, DDL + ", source string, taken int")
    key = lambda r: (str(r.doc_id), r["size"], r.taken)
    assert sorted(map(key, mixing.mixed(df).collect())) == sorted(map(key, mixing.mix(df).where("taken > 0").collect()))
    assert mixing.mixed(df.limit(0)).count() == 0


# language ID --------------------------------------------------------------------------------------------------------


def test_language_evidence(spark):
    r = random.Random(4)
    vocab = {"en": ["the", "with", "house", "thing"], "de": ["der", "und", "schön", "haus"], "fr": ["le", "être", "maison", "que"]}
    say = lambda k, n: " ".join(r.choice(vocab[k]) for _ in range(n))
    docs = spark.createDataFrame([(i, say(k, 60), k) for i in range(90) for k in vocab], DDL + ", lang string")
    model = langid.fit(docs)
    assert model.langs == ["de", "en", "fr", "und"]
    rows = [(i, f"http://www.a{'def'[i % 3]}.{['de', 'com', 'fr'][i % 3]}/x", f"<html lang='{['de', 'en', 'fr'][i % 3]}-XX'><p>{say(['de', 'en', 'fr'][i % 3], 20)}</p>") for i in range(120)]
    rows += [(900, "http://www.ad.de/y", "<html><p>ok</p>"), (901, None, None), (902, "x", ""), (903, "http://h.fr:80/", "<script>the with</script><!-- the -->")]
    got = {x.page_id: x for x in langid.identify_pages(spark.createDataFrame(rows, "page_id long, url string, html string"), model).collect()}
    assert len(got) == 124 and all(got[i].lang == ["de", "en", "fr"][i % 3] for i in range(120))
    assert got[900].lang == "de" and got[901].lang is None and got[902].lang is None and got[903].confidence == 0
    assert langid.accept(docs.withColumn("source", F.lit("s")), model).count() == 270
    assert langid.accept(edge_frame(spark), model).columns == edge_frame(spark).columns
    assert langid.identify_pages(spark.createDataFrame([], "page_id long, url string, html string"), model).count() == 0


def test_markup_language_after_a_long_preamble(spark):
    long = "<!-- licence <html lang='fr'> " + "x " * 200_000 + "-->\n" + " " * 3000 + "<!DOCTYPE html>"
    pages = [(0, "<!--x-->\n <!DOCTYPE html><html class='a' lang='de-AT'>eins"), (1, f"{long}<html class='a' lang='de-AT'>eins"), (2, f"{long}<html><p>eins <html lang=fr>"), (3, "<!-- open <html lang=fr>"), (4, None)]
    df = spark.createDataFrame([(i, "http://a.org/", h) for i, h in pages], "page_id long, url string, html string")
    assert [r[0] for r in df.orderBy("page_id").select(langid.markup_lang("html")).collect()] == ["de-AT", "de-AT", None, None, None]
    docs = spark.createDataFrame([(i, t, k) for i, (t, k) in enumerate([("eins zwei drei vier", "de"), ("un deux trois quatre", "fr")] * 5)], DDL + ", lang string")
    model = langid.fit(docs)
    tail = "<html lang=de>eins"
    found = [langid.identify_pages(spark.createDataFrame([(i, "http://a.org/", f"<!--{'x' * n}-->{tail}") for i in range(2)], df.schema), model).first().confidence for n in (1, 3000)]
    assert abs(found[0] - found[1]) < 1e-9  # the preamble is no text


def plain_trigrams(text):
    fold = [c + 32 if 65 <= c <= 90 else c if 97 <= c <= 122 or c >= 128 else 32 for c in text.encode()] + [32, 32]
    for a, b, c in zip(fold, fold[1:], fold[2:]):
        if (a, b) != (32, 32):
            x = (a * 0x9E3779B1 % 2**32) ^ (b * 0x85EBCA77 % 2**32) ^ (c * 0xC2B2AE3D % 2**32)
            yield x * 0x27D4EB2F % 2**32 >> 17, (a, b, c)


def test_language_posterior_equals_plain_bayes(spark):
    r = random.Random(14)
    vocab = {"de": "der und schön haus nicht".split(), "en": "the with house thing".split(), "fr": "le être maison que".split()}
    docs = spark.createDataFrame([(i * 3 + j, " ".join(r.choice(vocab[k]) for _ in range(30)), k) for i in range(20) for j, k in enumerate(vocab)], DDL + ", lang string")
    model = langid.fit(docs)
    rows = [(i, f"http://{r.choice(['a.b.de', 'c.b.de', 'x.org', 'y.fr'])}/", r.choice([None, "de", "en-GB", "it"]), r.choice(["xqzj vvkw qq zzz jjj", "", None, " ".join(r.choice(vocab[r.choice(list(vocab))]) for _ in range(9))])) for i in range(60)]
    got = langid.identify(spark.createDataFrame(rows, "id long, url string, said string, text string"), model, F.col("url"), F.col("said"), keep=["id"])
    got = {x.id: x for x in got.collect()}
    n, like, own = 4, {}, {}
    for i, _, _, t in rows:
        cells = list(plain_trigrams(t or ""))
        ll = [sum(model.logp[k][c] for c, _ in cells) for k in range(3)]
        other = sum(max(sum(model.letters[x] for x in f), -15 * np.log(2)) for _, f in cells)
        ll.append(other if other > sum(model.logp[3][c] for c, _ in cells) else -np.inf)
        like[i] = np.array(ll) * min(1, 40 / max(1, len(cells)))
        letters = any(f[0] != 32 for _, f in cells)
        e = np.exp(like[i] - like[i].max())
        own[i] = e / e.sum() if letters else np.zeros(n)
    tag = {None: 5, "de": 0, "en-GB": 1, "it": 4}
    total, told, count = sum(own.values()), np.zeros((6, n)), {}
    for i, u, d, _ in rows:
        told[tag[d]] += own[i]
        h = u[7:-1]
        for key in (h, ".".join(h.split(".")[-2:]) + "/", h.split(".")[-1] + "//"):
            count[key] = count.get(key, 0) + own[i]
    told = np.log((told + 0.5) / (told.sum(0) + 3))
    for i, u, d, _ in rows:
        if not own[i].sum():
            assert got[i].lang is None and got[i].confidence == 0
            continue
        h, prior = u[7:-1], (total + 1) / (total.sum() + n)
        for key in (h.split(".")[-1] + "//", ".".join(h.split(".")[-2:]) + "/", h):
            c = np.maximum(count[key] - own[i], 0)
            prior = (c + 5 * prior) / (c.sum() + 5)
        x = like[i] + np.log(prior) + told[tag[d]]
        e = np.exp(x - x.max())
        assert got[i].lang == model.langs[int(x.argmax())] and abs(got[i].confidence - (e / e.sum()).max()) < 1e-4


def test_rows_do_not_touch_their_neighbours():
    """Scores of a row are the same alone, in any order and beside any other row."""
    import pyarrow as pa

    texts = ["hello there", "ok", "", None, "zzz", "abc", "a", "é", "hello there", "word " * 50]
    lm = langid.Model(["a", "b", "und"], np.random.RandomState(1).randn(3, 1 << 15).astype(np.float32), np.random.RandomState(2).randn(256).astype(np.float32))
    om = ordinal.Model(np.random.RandomState(3).randn(ordinal._SIZE).astype(np.float32), np.array([0.0, 1.0]))
    alone = [(langid.likelihoods(pa.array([t], pa.string()), lm)[0][0].tolist(), ordinal.scores(pa.array([t], pa.string()), om)[0]) for t in texts]
    r = random.Random(1)
    for _ in range(20):
        order = [r.randrange(len(texts)) for _ in range(r.randint(1, 30))]
        column = pa.array([texts[i] for i in order], pa.string())
        ll, s = langid.likelihoods(column, lm)[0], ordinal.scores(column, om)
        assert [(x.tolist(), y) for x, y in zip(ll, s)] == [alone[i] for i in order]


def test_unknown_languages_and_junk_are_rejected(spark):
    r = random.Random(5)
    say = lambda words, n: " ".join(r.choice(words) for _ in range(n))
    vocab = {"en": "the with house thing over under".split(), "de": "der und schön haus nicht über".split()}
    docs = [(i * 2 + j, say(vocab[k], 40), k, "s") for i in range(60) for j, k in enumerate(vocab)]
    bad = [(900, "xq zjk vvwq pqx jjz kqwx zzvq", "en", "s"), (901, "нет никто не знает этот язык", "de", "s"), (902, "kaikille tänään hyvää huomenta metsään", "de", "s"), (903, "12 %% 34", "en", "s"), (904, None, None, None), (905, "", "xx", "s")]
    df = spark.createDataFrame(docs + bad, DDL + ", lang string, source string").withColumn("confidence", F.lit("mine")).withColumn("text_lang", F.lit(1))
    model = langid.fit(spark.createDataFrame(docs, DDL + ", lang string, source string"))
    kept = langid.accept(df, model)
    assert kept.columns == df.columns and sorted(r.doc_id for r in kept.collect()) == sorted(d[0] for d in docs)
    assert langid.accept(df.limit(0), model).count() == 0


def test_markup_is_taken_out_in_one_pass():
    assert langid.plain("a<b c='x'>d</b><!-- e --><script>f<g></script >h&amp;<style>i").split() == ["a", "d", "h&"]
    assert langid.plain("a<!--b-->c").split() == ["a", "c"] and langid.plain("x < y").split() == ["x", "<", "y"]
    assert langid.plain("<script>no</script>yes").strip() == "yes" and langid.plain("a<!-- open").strip() == "a"
    import time

    for piece in ("<!--", "<script>", "<", "<a "):
        began = time.perf_counter()
        langid.plain(piece * 500_000)
        assert time.perf_counter() - began < 5


def test_samples_are_whole_and_stable(spark):
    from tracekit.llm import common

    df = spark.range(50_000).withColumnRenamed("id", "doc_id")
    one, two = (sorted(r.doc_id for r in common.smallest(df.repartition(n), 40, "doc_id").collect()) for n in (1, 9))
    assert one == two and len(one) == 40
    assert common.smallest(df.limit(7), 40, "doc_id").count() == 7 and common.smallest(df.limit(0), 40, "doc_id").count() == 0
    same = spark.range(9000).selectExpr("1L as doc_id")
    assert common.smallest(same, 40, "doc_id").count() == 40


# ordinal quality ------------------------------------------------------------------------------------------------------


def test_ordinal_grades(spark):
    r = random.Random(6)
    texts, grades = [], []
    for i in range(300):
        g = i % 3
        texts.append(" ".join(r.choice([["junk", "###", "spam"], ["plain", "words", "here"], ["fine", "prose", "reads"]][g] + ["the", "of"]) for _ in range(30)))
        grades.append(g)
    model = ordinal.fit_local(texts, np.array(grades), 3)
    assert list(model.thresholds) == sorted(model.thresholds)
    docs = spark.createDataFrame(list(enumerate(texts)), DDL)
    got = {x.doc_id: x for x in ordinal.grade(docs, model).collect()}
    assert sum(round(got[i].expected_grade) == g for i, g in enumerate(grades)) >= 270
    assert all(x.tails == sorted(x.tails, reverse=True) for x in got.values())
    assert ordinal.grade(edge_frame(spark), model).count() == len(EDGE)
    assert ordinal.grade(spark.createDataFrame([], DDL), ordinal.fit_local([], np.array([], int), 3)).count() == 0


def test_ordinal_scores_equal_plain_sums(spark):
    r = random.Random(16)
    texts = [" ".join(r.choice(["Aa", "bé", "c", "ddd"]) for _ in range(r.randint(0, 12))) for _ in range(40)] + [None, "x", "xy"]
    model = ordinal.Model(np.random.RandomState(5).randn(ordinal._SIZE).astype(np.float32), np.array([-0.5, 0.7]))
    from tracekit.llm.textscan import FOLDED, Words
    import pyarrow as pa

    word = {w: int(Words(pa.array([w.decode()]), FOLDED).hash[0]) >> 47 for w in {x for t in texts for x in (t or "").encode().lower().split()}}
    got = {x.doc_id: x for x in ordinal.grade(spark.createDataFrame(list(enumerate(texts)), DDL), model).collect()}
    for i, t in enumerate(texts):
        raw = (t or "").encode()
        w = raw.lower().split()
        s = sum(float(model.weights[word[x]]) / len(w) ** 0.5 for x in w)
        for a, b, c in zip(raw, raw[1:], raw[2:]):
            x = (a * 0x9E3779B1 % 2**32) ^ (b * 0x85EBCA77 % 2**32) ^ (c * 0xC2B2AE3D % 2**32)
            s += float(model.weights[(x * 0x27D4EB2F % 2**32 >> 17) + (1 << 17)]) * 8 / len(raw)
        want = [1 / (1 + np.exp(k - s)) for k in model.thresholds]
        assert np.allclose(got[i].tails, want, atol=1e-4) and abs(got[i].expected_grade - sum(want)) < 2e-4 and got[i].kept == (got[i].tails[0] >= 0.5)


def test_conflicting_ratings_take_the_lowest(spark):
    docs = spark.createDataFrame([(i, "good fine text" if i % 2 else "junk spam ###") for i in range(60)], DDL)
    low = [(i, i % 2) for i in range(60)]
    one = ordinal.fit(docs, spark.createDataFrame(low, "doc_id long, grade int"), 2)
    two = ordinal.fit(docs, spark.createDataFrame(low + [(i, 1) for i in range(60)] + [(None, 1), (3, None), (999, 1)], "doc_id long, grade int"), 2)
    assert np.array_equal(one.weights, two.weights) and np.array_equal(one.thresholds, two.thresholds)


# licences -------------------------------------------------------------------------------------------------------------


def test_licences(spark):
    mit = licences.KNOWN[0][1]
    rows = [(1, "Copyright (c) 2024 Some One\n\n" + mit.upper()), (2, mit.replace(",", " ;").replace("\n", "\r\n")), (3, mit + " and more"), (4, "Released under the MIT Licence!"), (5, None), (6, ""), (7, "© 2020"), (8, "released  under the mit license"), (8, "released  under the mit license")]
    got = licences.scan(spark.createDataFrame(rows, DDL + "").withColumn("licence", F.lit("x"))).orderBy("doc_id").collect()
    assert [(r.doc_id, r.licence) for r in got] == [(1, "MIT"), (2, "MIT"), (3, None), (4, "MIT"), (5, None), (6, None), (7, None), (8, "MIT"), (8, "MIT")]
    assert got[4].canonical_sha256 is None and got[6].canonical_sha256 is None
    assert licences.scan(spark.createDataFrame([], DDL)).count() == 0


def plain_licence(text):
    """The normal form written anew with Python's re."""
    t = re.sub(r"(?m)^[^\W\d_]{0}[^A-Za-z\u0080-\U0010ffff\n]*(?:copyright\b(?=[^\n]*(?:\(c\)|\u00a9|\d{4}))|\(c\)|\u00a9|all rights reserved)[^\n]*$", " ", text.lower())
    t = " ".join(re.sub(r"[\W_]+", " ", t.replace("&", " and ")).split())
    for a, b in sorted(licences.SPELLINGS, key=lambda p: -len(p[0])):
        t = re.sub(rf"\b{a}\b", b, t)
    return t


def test_registry_of_whole_texts(spark, tmp_path):
    """Licence files of the machine, where it has them, and made-up ones: each is found again in other dress."""
    import os

    folder, r = tmp_path / "licences", random.Random(7)
    folder.mkdir()
    for i in range(6):
        (folder / f"made-{i}.txt").write_text(f"Licence number {i} & notice\nCopyright (c) 2020 A. Author\n" + " ".join(r.choice(["you", "may", "use", "organisation", "favour"]) for _ in range(200)))
    if os.path.isdir("/usr/share/common-licenses"):
        for name in ("GPL-3", "Apache-2.0", "MPL-2.0", "BSD"):
            if os.path.isfile(f"/usr/share/common-licenses/{name}"):
                (folder / name).write_text(open(f"/usr/share/common-licenses/{name}").read())
    texts = {p.name.removesuffix(".txt"): p.read_text() for p in folder.iterdir()}
    registry = licences.registry_from_folder(spark, f"file://{folder}")
    assert {x.licence for x in registry.collect()} == set(texts)
    dress = [lambda t: t, str.upper, lambda t: t.replace("\n", "\n\n  * ").replace(",", ""), lambda t: "\u00a9 1999 Someone Else\n" + t.replace("licence", "license").replace("favour", "favor")]
    rows = [(i, f(t), n) for i, (n, t, f) in enumerate((n, t, f) for n, t in texts.items() for f in dress)]
    rows += [(900, next(iter(texts.values())) + " and more", None), (901, "nothing", None)]
    got = {x.doc_id: x for x in licences.scan(spark.createDataFrame([x[:2] for x in rows], DDL), registry).collect()}
    assert {i: got[i].licence for i, _, _ in rows} == {i: n for i, _, n in rows}
    for i, t, _ in rows:
        assert got[i].canonical_sha256 == hashlib.sha256(plain_licence(t).encode()).hexdigest()
    assert licences.scan(spark.createDataFrame([(1, "x")], DDL), registry.limit(0)).first().licence is None


# quality rules ----------------------------------------------------------------------------------------------------------


def plain_base(text):
    raw = (text or "").encode()
    w = WORD.findall(raw)
    g = [tuple(w[i : i + 5]) for i in range(len(w) - 4)]
    c, hit = Counter(g), set()
    for i, x in enumerate(g):
        if c[x] > 1:
            hit |= set(range(i, i + 5))
    seen, dup = set(), 0
    for line in (text or "").split("\n"):
        dup += line in seen and bool(WORD.search(line.encode()))
        seen.add(line)
    return len(w), sum(len(x.decode()) for x in w), sum(ch in "#*$%&|<>" for ch in text or ""), dup, len(hit)


def test_base_counts_and_distances(spark):
    r = random.Random(8)
    texts = [t for _, t in EDGE] + ["é " * 7, "a\n\na\na b\n\n", "# $ |x|"]
    texts += [r.choice([" ", "\n"]).join(r.choice(["the", "é", "#", "of", "z y"]) for _ in range(r.randint(0, 60))) for _ in range(200)]
    df = spark.createDataFrame([(i, t, r.choice(["en", "xx", None])) for i, t in enumerate(texts)], DDL + ", lang string")
    refs = quality_rules.fit_references(df)
    got = quality_rules.judge(df, refs).orderBy("doc_id").collect()
    assert [tuple(x)[1:6] for x in got] == [plain_base(t) for t in texts]
    assert all(not x.kept or not x.base_failed for x in got)
    assert quality_rules.judge(df.limit(0), refs).count() == 0
    p, q = np.array([0.5, 0.5, 0.0]), np.array([0.0, 0.5, 0.5])
    assert abs(quality_rules.js_distance(p, q) - 0.5**0.5) < 1e-12 and quality_rules.js_distance(p, p) == 0


def test_quality_verdicts_equal_plain_counts(spark):
    """Common words, references, both distances and `kept` of whole texts, counted anew in plain Python."""
    import pyarrow as pa

    from tracekit.llm.textscan import Words

    r = random.Random(18)
    vocab = {"en": [f"en{i}" for i in range(70)], "de": [f"dé{i}" for i in range(50)], None: ["x", "y"]}
    rows = [(i, " ".join(r.choice(vocab[k])[: r.choice([9, 9, 3])] + r.choice(["", "", ".", "!"]) for _ in range(r.choice([5, 80, 120]))), r.choice([k, k, "de"])) for i in range(90) for k in [r.choice(list(vocab))]]
    rows += [(900, "## $$ %% " * 60, "en"), (901, None, "de"), (902, "", None), (903, "ABC 123 " * 50, "zz")]
    def tokens(t):
        raw = bytes(c + 32 if 65 <= c <= 90 else c if 48 <= c <= 57 or c >= 97 and c <= 122 or c >= 127 else 32 for c in (t or "").encode())
        return raw.split(b" ")

    split = lambda t: [x for x in tokens(t) if x]
    df = spark.createDataFrame(rows, DDL + ", lang string")
    refs = quality_rules.fit_references(df)
    assert refs.words_of.langs == ["de", "en", "zz"]
    group = lambda k: refs.words_of.langs.index(k) if k in refs.words_of.langs else 3
    every = sorted({x for _, t, _ in rows for x in split(t)})
    key = dict(zip(every, Words(pa.array([b" ".join(every)], pa.binary())).hash.view(np.int64).tolist()))
    count = [Counter() for _ in range(4)]
    for _, t, k in rows:
        count[group(k)].update(split(t))
    common = [[w for w, _ in sorted(c.items(), key=lambda x: (-x[1], key[x[0]]))[:40]] for c in count]

    def hists(t, g):
        raw, w = (t or "").encode(), split(t)
        kinds = [0 if 97 <= c <= 122 else 1 if 65 <= c <= 90 else 2 if 48 <= c <= 57 else 3 if c == 32 or 9 <= c <= 13 else 4 if c in b".,;:?'\"-()" else 6 if c >= 0xC0 else 7 if c >= 0x80 else 5 for c in raw]
        words = [sum(x == m for x in w) for m in common[g]]
        words += [0] * (40 - len(words))
        return [kinds.count(i) for i in range(7)], [*words, len(w) - sum(words)]

    sums = [[[0] * 7, [0] * 41] for _ in range(4)]
    for _, t, k in rows:
        for total, h in zip(sums[group(k)], hists(t, group(k))):
            for i, v in enumerate(h):
                total[i] += v * 1_000_000 // max(1, sum(h))

    def far(p, q):
        if not sum(p) or not sum(q):
            return 0.0
        p, q = [x / sum(p) for x in p], [x / sum(q) for x in q]
        part = lambda a, b: sum(x * np.log2(2 * x / (x + y)) for x, y in zip(a, b) if x)
        return max(0.0, (part(p, q) + part(q, p)) / 2) ** 0.5

    got = {x.doc_id: x for x in quality_rules.judge(df, refs).collect()}
    for i, t, k in rows:
        pick = [group(k)] if group(k) < 3 else range(4)
        c, w = min(([far(a, b) for a, b in zip(hists(t, g), sums[g])] for g in pick), key=sum)
        n = plain_base(t)
        failed = n[0] < 10 or 100 * n[4] > 20 * n[0]
        chars = sum(hists(t, 0)[0])
        bad = chars >= 200 and c > 0.25 or len(split(t)) >= 60 and w > 0.40
        assert abs(got[i].class_distance - c) < 1e-5 and abs(got[i].word_distance - w) < 1e-5
        assert (got[i].base_failed, got[i].kept) == (failed, not failed and not bad)


# decontamination ----------------------------------------------------------------------------------------------------------


def test_leaks_in_one_and_several_automata(spark):
    item = "One two, three-four five six seven eight nine ten eleven twelve"
    bench = spark.createDataFrame([(1, item), (2, item), (3, "short É item"), (4, None), (5, "?!"), (6, "z " * 40)], "item_id long, text string")
    docs = spark.createDataFrame([(1, "x ONE TWO three four; five six seven eight nine TEN eleven y"), (2, "a SHORT É   item."), (2, "a SHORT É   item."), (3, None), (4, "one two three"), (5, "z " * 15), (6, "shortÉ item short")], DDL)
    want = [(1, 13, 11, 2, True), (2, 4, 3, 1, True), (2, 4, 3, 1, True), (3, 0, 0, 0, False), (4, 3, 0, 0, False), (5, 15, 15, 1, True), (6, 3, 0, 0, False)]
    for size in (1 << 20, 20_000):
        got = decontam.find_leaks(docs, bench, automaton_bytes=size).orderBy("doc_id").collect()
        assert [(r.doc_id, r.n_words, r.n_hit, r.n_items, r.contaminated) for r in got] == want
        assert got[0].items_sha256 == hashlib.sha256(b"1,2").hexdigest() and got[3].items_sha256 == hashlib.sha256(b"").hexdigest()
        text = docs.where("doc_id = 1").first().text
        assert text[got[0].spans[0].start : got[0].spans[0].end] == "ONE TWO three four; five six seven eight nine TEN eleven"
        assert sorted(r.doc_id for r in decontam.drop_leaks(docs, bench, automaton_bytes=size).collect()) == [3, 4, 6]
    assert decontam.find_leaks(docs, bench.limit(0)).where("contaminated").count() == 0
    assert decontam.find_leaks(docs.limit(0), bench).count() == 0


# chat ------------------------------------------------------------------------------------------------------------------------


def test_chat_round_trip(spark):
    r = random.Random(10)
    bits = ["<|im_end|>", "<|im_start|>", "\n", "\\", "<", "|", "a", "<\\|", "%0A", "%", "é", "<\\\\|im_end|>\n", ""]
    rows = []
    for c in range(60):
        for t in range(r.randint(1, 7)):
            rows.append((c if c else None, t, r.choice(["user", "assistant", "assistant", "sys%tem\nx", None]), r.choice([None, "".join(r.choice(bits) for _ in range(r.randint(0, 9)))])))
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("example", F.lit(1))
    examples = chat.expand(df).collect()
    got = {x.conv_id: x for x in chat.read_back(chat.expand(df)).collect()}
    for conv in {x[0] for x in rows}:
        turns = sorted((t, role or "", text or "") for c, t, role, text in rows if c == conv)
        loss = "".join(x[2] for x in turns if x[1] == "assistant")
        digest = hashlib.sha256("".join(f"{a}\n{b}\n" for _, a, b in turns).encode()).hexdigest()
        g = got[conv]
        assert (g.n_turns, g.turns_sha256, g.loss_chars, g.loss_sha256) == (len(turns), digest, len(loss), hashlib.sha256(loss.encode()).hexdigest())
        own = [e for e in examples if e.conv_id == conv]
        replies = sum(x[1] == "assistant" for x in turns)
        assert len(own) == replies + (turns[-1][1] != "assistant") and g.formatted_chars == sum(len(e.formatted) for e in own)
    assert chat.read_back(chat.expand(df.limit(0))).count() == 0


# pipeline ---------------------------------------------------------------------------------------------------------------------


def test_pipeline_stages(spark, sf_dir):
    import corpus_pipeline as P
    from tests.llm.test_ngram_join import brute
    from tests.llm.test_substring import brute as cut

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for (name, stage), check in zip(P.STAGES, (None, "near", "cut", "leak", None)):
        out = stage(spark, docs, sf_dir)
        rows, before = {r.doc_id: r for r in out.collect()}, [(r.doc_id, r.text) for r in docs.collect()]
        if name != "mixing":
            assert out.columns == docs.columns and len(rows) <= len(before)
        if check == "near":
            assert set(rows) == {i for i, _, c in brute(before) if i == c}
        if check == "cut":
            want = {i: h for i, n, gone, h in cut(before) if not n or gone < n}
            assert {i: hashlib.sha256(b" ".join((r.text or "").encode().split())).hexdigest() for i, r in rows.items()} == want
        docs = spark.createDataFrame(list(rows.values()), out.schema)
    assert 0 < len(rows) and all(r.taken == r.epochs * r["size"] for r in rows.values())
    assert P.run(spark, sf_dir).count() == len(rows)


def test_pipeline_edges(spark, tmp_path):
    """Null and blank texts, repeated ids and rows, null ids and sources, columns that clash, and an empty table."""
    import corpus_pipeline as P

    r = random.Random(20)
    vocab = [f"word{i}" for i in range(400)]
    say = lambda n: " ".join(r.choice(vocab) for _ in range(n))
    base, passage = [say(60) for _ in range(30)], say(25)
    rows = [(i, t, "en", f"s{i % 3}") for i, t in enumerate(base)]
    rows += [(40, base[3], "en", "s1"), (41, base[4] + " tail", None, None), (42, f"{say(30)} {passage} {say(30)}", "en", "s0"), (43, f"{say(20)} {passage}", "en", "s0")]
    rows += [(5, base[5], "en", "s2"), (5, say(40), "en", "s2"), (None, say(50), "en", "s1"), (50, None, "en", "s0"), (51, "", None, None), (52, " \n", "de", "s0"), (53, "x" * 300_000, "en", "s0")]
    df = spark.createDataFrame(rows, DDL + ", lang string, source string").withColumn("n_chars", F.length("text").cast("long"))
    df = df.withColumn("rest", F.lit(1)).withColumn("pid", F.lit("p")).withColumn("size", F.lit(9)).withColumn("_id", F.lit(2))
    spark.createDataFrame([(1, base[7]), (2, None)], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    for docs, some in ((df, True), (df.limit(0), False)):
        for k, (_, stage) in enumerate(P.STAGES):
            out = stage(spark, docs, str(tmp_path))
            out.write.mode("overwrite").parquet(str(tmp_path / f"out{k}{some}"))
            docs = spark.read.parquet(str(tmp_path / f"out{k}{some}"))
            if k < 4:
                assert docs.columns == df.columns
        got = docs.collect()
        ids = [x.doc_id for x in got]
        assert bool(got) == some and not {7, 40, 41, 50, 51, 52} & set(ids)
        assert all(x.taken == x.epochs * x["size"] > 0 and x.n_chars == len(x.text) for x in got)
        if some:
            assert ids.count(5) <= 1 and passage not in {x.doc_id: x.text for x in got}.get(43, "")
