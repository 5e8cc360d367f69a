"""Quality rules by distribution divergence.

Two histograms of each text, of character classes and of a language's common words, are compared with the language's
reference by Jensen-Shannon distance.  Which words are common, and both references, are counted over the whole corpus,
by language.  Guards: too short a text is not judged by a histogram.  Base rules (word count, repetition) come first.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tracekit.llm.textscan import U64, Words, grams, inside, mix, release, row_slices, table

#: Common words of a language, and languages with references of their own (those of most rows); rows of all others, and
#: of none, share one more group.
WORDS, MAX_LANGS = 40, 128
#: Histogram distances above which a text fails, and the least characters and words for which they are looked at.
MAX_CLASS, MAX_WORD, MIN_CHARS, MIN_WORDS = 0.25, 0.40, 200, 60
_SYMBOLS = b"#*$%&|<>"
_PUNCT = bytes(c for c in range(33, 127) if not chr(c).isalnum())
_SPLIT = table(bytes([*range(0, 33), *_PUNCT]), lower=True)


def _classes() -> np.ndarray:
    """0 lower, 1 upper, 2 digit, 3 blank, 4 sentence marks, 5 other ASCII, 6 beyond ASCII, 7 continuation bytes."""
    out = np.full(256, 5, np.int64)
    out[97:123], out[65:91], out[48:58] = 0, 1, 2
    out[[32, 9, 10, 11, 12, 13]] = 3
    out[list(b".,;:?'\"-()")] = 4
    out[0xC0:], out[0x80:0xC0] = 6, 7
    return out


_CLASS, _N_CLASS = _classes(), 7
_IS_SYMBOL = np.isin(np.arange(256), list(_SYMBOLS))
_UNIT = 1_000_000


def _sums(flags: np.ndarray, offs: np.ndarray) -> np.ndarray:
    return np.diff(np.r_[0, np.cumsum(flags, dtype=np.int64)][offs])


@dataclass
class Lexicon:
    """Languages, and their common words as ascending hashes with the group and rank of each; the last group is that of
    all other and unknown languages.
    """

    langs: list[str]
    keys: np.ndarray
    group: np.ndarray
    rank: np.ndarray

    def groups(self, tags: list) -> np.ndarray:
        place = {t: i for i, t in enumerate(self.langs)}
        return np.array([place.get(t, len(self.langs)) for t in tags], np.int64)


def histograms(column, words: Lexicon) -> tuple[np.ndarray, np.ndarray]:
    """(rows x classes, rows x groups x common words and the rest)."""
    w = Words(column, _SPLIT)
    kind = _CLASS[w.data]
    by_class = np.stack([_sums(kind == c, w.offs) for c in range(_N_CLASS)], 1)
    by_word = np.zeros((w.rows, len(words.langs) + 1, WORDS + 1), np.int64)
    lo, hi = np.searchsorted(words.keys, w.hash, "left"), np.searchsorted(words.keys, w.hash, "right")
    doc = w.doc_of_word()
    while (hit := np.flatnonzero(lo < hi)).size:  # a word can be common in several languages
        lo, hi, doc = lo[hit], hi[hit], doc[hit]
        np.add.at(by_word, (doc, words.group[lo], words.rank[lo]), 1)
        lo = lo + 1
    by_word[:, :, WORDS] = w.counts()[:, None] - by_word[:, :, :WORDS].sum(2)
    return by_class, by_word


def js_distance(p: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Square root of the Jensen-Shannon divergence in bits, along the last axis; 0 where either is empty."""
    sp, sq = p.sum(-1, keepdims=True), q.sum(-1, keepdims=True)
    p, q = p / np.maximum(sp, 1e-300), q / np.maximum(sq, 1e-300)
    m = (p + q) / 2
    with np.errstate(divide="ignore", invalid="ignore"):
        d = (np.where(p > 0, p * np.log2(p / m), 0).sum(-1) + np.where(q > 0, q * np.log2(q / m), 0).sum(-1)) / 2
    return np.where((sp[..., 0] > 0) & (sq[..., 0] > 0), np.sqrt(np.maximum(d, 0)), 0.0)


@dataclass
class References:
    """Mean histograms by group of the lexicon."""

    words_of: Lexicon
    classes: np.ndarray
    words: np.ndarray


def fit_lexicon(docs: DataFrame) -> Lexicon:
    """The WORDS most frequent words of each language over the whole corpus, by occurrences, ties by hash.

    Partitions count their own words and hand them over in bounded heaps; the most frequent of each language are taken
    in two steps, so no task holds a whole language's vocabulary.
    """
    rows = docs.groupBy("lang").count().where("lang is not null").orderBy(F.desc("count"), "lang").limit(MAX_LANGS).collect()
    langs = sorted(r.lang for r in rows)
    names = Lexicon(langs, *(np.zeros(0, k) for k in (U64, np.int64, np.int64)))

    def run(batches):
        held: list[list] = [[] for _ in range(len(langs) + 1)]
        size = 0

        def heap():
            for g, parts in enumerate(held):
                if parts:
                    key = np.concatenate([k for k, _ in parts])
                    keys, at = np.unique(key, return_inverse=True)
                    n = np.bincount(at, np.concatenate([c for _, c in parts])).astype(np.int64)
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(keys), g, np.int32)), pa.array(keys.view(np.int64)), pa.array(n)], names=["grp", "key", "n"])
                parts.clear()

        for batch in batches:
            for a, k in row_slices(batch.column(1)):
                w = Words(batch.column(1).slice(a, k), _SPLIT)
                group = names.groups(batch.column(0).slice(a, k).to_pylist())[w.doc_of_word()]
                for g in np.unique(group):
                    keys, n = np.unique(w.hash[group == g], return_counts=True)
                    held[g].append((keys, n))
                    size += len(keys)
                if size > 2_000_000:
                    yield from heap()
                    size = 0
        yield from heap()
        release()

    counted = docs.selectExpr("cast(lang as string) as lang", "cast(text as string) as text").mapInArrow(run, "grp int, key long, n long").groupBy("grp", "key").agg(F.sum("n").alias("n"))
    for by in (["grp", F.pmod("key", F.lit(32))], ["grp"]):
        counted = counted.withColumn("rank", F.row_number().over(Window.partitionBy(*by).orderBy(F.desc("n"), "key")) - 1).where(F.col("rank") < WORDS)
    found = sorted((r.key % 2**64, r.grp, r["rank"]) for r in counted.collect())
    key, group, rank = zip(*found) if found else ((), (), ())
    return Lexicon(langs, np.array(key, U64), np.array(group, np.int64), np.array(rank, np.int64))


def fit_references(docs: DataFrame) -> References:
    """Sums of every text's normalised histograms, so long texts weigh no more than others; every row of the corpus
    counts, and only sums (a fixed number of cells per partition) are exchanged, as whole numbers that add up alike in
    any order.  Null texts count as empty; an empty table gives empty references, which no text is far from.
    """
    words = fit_lexicon(docs)
    n, width = len(words.langs) + 1, _N_CLASS + WORDS + 1

    def run(batches):
        total = np.zeros((n, width), np.int64)
        for batch in batches:
            for a, k in row_slices(batch.column(1)):
                c, w = histograms(batch.column(1).slice(a, k), words)
                group = words.groups(batch.column(0).slice(a, k).to_pylist())
                w = w[np.arange(len(w)), group]
                c = c * _UNIT // np.maximum(c.sum(-1, keepdims=True), 1)
                w = w * _UNIT // np.maximum(w.sum(-1, keepdims=True), 1)
                np.add.at(total, group, np.c_[c, w])
        cells = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(cells, pa.int64()), pa.array(total.ravel()[cells], pa.int64())], names=["cell", "n"])
        release()

    total = np.zeros(n * width)
    for r in docs.selectExpr("cast(lang as string) as lang", "cast(text as string) as text").mapInArrow(run, "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n")).collect():
        total[r.cell] = r.n
    total = total.reshape(n, width)
    return References(words, total[:, :_N_CLASS], total[:, _N_CLASS:])


def base_counts(column) -> dict[str, np.ndarray]:
    w = Words(column)
    n, start = w.counts(), w.data < 0x80
    lead = start | (w.data >= 0xC0)
    total = np.r_[0, np.cumsum(lead, dtype=np.int64)]
    chars = np.r_[0, np.cumsum(total[w.ends] - total[w.starts])][w.ptr] if len(w.starts) else np.zeros(w.rows + 1, np.int64)
    repeated = np.zeros(len(w.starts) + 1, np.int64)
    if len(w.starts) >= 5:
        doc = w.doc_of_word()
        at = np.flatnonzero(inside(w.ptr, 5, len(w.starts)))
        with np.errstate(over="ignore"):
            key = mix(grams(w.hash, 5, 1)[at] + doc[at].astype(U64) * U64(0x9E3779B97F4A7C15))
        order = np.argsort(key)
        same = np.flatnonzero(key[order[1:]] == key[order[:-1]])
        twice = np.zeros(len(at), bool)
        twice[order[same]] = twice[order[same + 1]] = True
        np.add.at(repeated, at[twice], 1)
        np.add.at(repeated, at[twice] + 5, -1)
    lines = []
    for t in column.to_pylist():
        parts = (t or "").split("\n")
        dup = 0
        if len(parts) > 1 and len(set(parts)) < len(parts):
            seen: set = set()
            for x in parts:
                if x in seen:
                    dup += bool(x.strip(" \t\n\r\x0b\x0c"))
                seen.add(x)
        lines.append(dup)
    return {
        "n_words": n, "word_chars": np.diff(chars), "n_symbols": _sums(_IS_SYMBOL[w.data], w.offs), "n_dup_lines": np.array(lines, np.int64),
        "n_repeat_words": np.diff(np.r_[0, np.cumsum(np.cumsum(repeated)[:-1] > 0)][w.ptr]) if len(w.starts) else np.zeros(w.rows, np.int64),
    }


_DDL = "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, class_distance double, word_distance double"


def judge(docs: DataFrame, refs: References, max_class: float = MAX_CLASS, max_word: float = MAX_WORD, min_chars: int = MIN_CHARS, min_words: int = MIN_WORDS) -> DataFrame:
    """One row per input row: base counts, base_failed, both distances and kept.

    A text is held against its own language's reference; where lang is null or has none, against the nearest of all, that
    of other languages included.  Null text counts as empty and fails the base rule.  Repeated rows are judged alike;
    only doc_id, lang and text are read.  An empty table gives an empty result.
    """
    words, n = refs.words_of, len(refs.words_of.langs)

    def distances(column, tags):
        c, w = histograms(column, words)
        group = words.groups(tags)
        row = np.arange(len(group))
        cd, wd = js_distance(c, refs.classes[group]), js_distance(w[row, group], refs.words[group])
        free = np.flatnonzero(group == n)
        if len(free):
            far = [(js_distance(c[free], np.broadcast_to(refs.classes[g], c[free].shape)), js_distance(w[free, g], np.broadcast_to(refs.words[g], w[free, g].shape))) for g in range(n + 1) if refs.classes[g].any()]
            if far:
                cs, ws = (np.stack(x, 1) for x in zip(*far))
                best = (cs + ws).argmin(1)
                cd[free], wd[free] = cs[np.arange(len(free)), best], ws[np.arange(len(free)), best]
        return c.sum(1), w[:, 0].sum(1), cd, wd

    def run(batches):
        for batch in batches:
            for a, k in row_slices(batch.column(2)):
                part = batch.slice(a, k)
                base = base_counts(part.column(2))
                chars, size, cd, wd = distances(part.column(2), part.column(1).to_pylist())
                failed = (base["n_words"] < 10) | (100 * base["n_repeat_words"] > 20 * base["n_words"])
                bad = (chars >= min_chars) & (cd > max_class) | (size >= min_words) & (wd > max_word)
                yield pa.RecordBatch.from_arrays([part.column(0), *(pa.array(base[k], pa.int64()) for k in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")), pa.array(failed), pa.array(~failed & ~bad), pa.array(cd), pa.array(wd)], names=[x.split()[0] for x in _DDL.split(", ")])
        release()

    return docs.selectExpr("cast(doc_id as long) as doc_id", "cast(lang as string) as lang", "cast(text as string) as text").mapInArrow(run, _DDL)
