"""Toxicity by nearest labelled examples under exact TF-IDF cosine, found through a block-max inverted index.

Terms are words and word beginnings (4 to 6 bytes) that are clearly associated with the label in a bounded sample of
labelled rows; their document frequencies are counted over the whole corpus.  Every text also holds one anchor term of
fixed weight, so texts without any term have a vector too and cosine grows with the number of terms.  The index keeps,
per term, postings in blocks of similar examples with the block's largest weight; a query opens blocks in the order of
their upper bounds and stops when no unopened block can reach the k-th neighbour.  Neighbours vote by inverse distance;
votes become probabilities by a logistic fit on the sample's own leave-one-out votes.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracekit.llm import common
from tracekit.llm.textscan import SPACES, U64, Words, mix, table

#: Labelled documents that terms, examples and calibration come from.
SAMPLE_ROWS = 9000
MIN_G2, MIN_ODDS, ANCHOR, NEIGHBOURS, BLOCK = 20.0, 3.0, 1.0, 25, 64
THRESHOLD = 0.3
_SPLIT = table(bytes([*SPACES, *range(0, 9), *range(14, 32), *range(33, 48), *range(58, 65), *range(91, 97), *range(123, 128)]), lower=True)


def terms_of(column) -> tuple[np.ndarray, np.ndarray, int]:
    """(term, row, rows), one entry per occurrence."""
    w = Words(column, _SPLIT)
    doc, size = w.doc_of_word(), w.ends - w.starts
    low = _SPLIT[w.data].astype(U64)
    keys, rows = [w.hash], [doc]
    for k in (4, 5, 6):
        long = np.flatnonzero(size > k)
        at, key = w.starts[long], np.full(len(long), k, U64)
        for j in range(k):
            key = (key << U64(8)) | low[at + j]
        keys.append(mix(key))
        rows.append(doc[long])
    return np.concatenate(keys), np.concatenate(rows), w.rows


def _pairs(keys: np.ndarray, rows: np.ndarray):
    """Distinct (row, key) pairs and their counts, by row."""
    order = np.lexsort((keys, rows))
    keys, rows = keys[order], rows[order]
    new = np.ones(len(keys), bool)
    new[1:] = (keys[1:] != keys[:-1]) | (rows[1:] != rows[:-1])
    at = np.flatnonzero(new)
    return keys[at], rows[at], np.diff(np.r_[at, len(keys)])


def select_terms(texts: list, labels: np.ndarray) -> np.ndarray:
    """Ascending keys of all terms whose likelihood-ratio statistic against the label is MIN_G2 or more."""
    parts = {}
    for a in range(0, len(texts), 512):
        keys, rows, _ = terms_of(pa.array(texts[a : a + 512], pa.string()))
        keys, rows, _ = _pairs(keys, rows)
        hit = labels[a : a + 512][rows]
        for y in (0, 1):
            parts.setdefault(y, []).append(keys[hit == y])
    counts = [np.unique(np.concatenate(parts.get(y, [np.zeros(0, U64)])), return_counts=True) for y in (0, 1)]
    keys = counts[1][0][counts[1][1] >= 3]
    if not len(keys):
        return keys
    pos = counts[1][1][counts[1][1] >= 3].astype(float)
    neg = np.zeros(len(keys))
    if len(counts[0][0]):
        at = np.minimum(np.searchsorted(counts[0][0], keys), len(counts[0][0]) - 1)
        neg = np.where(counts[0][0][at] == keys, counts[0][1][at], 0).astype(float)
    n1, n0 = max(1.0, float((labels == 1).sum())), max(1.0, float((labels == 0).sum()))
    share = (pos + neg) / (n1 + n0)

    def part(k, n, p):
        q = k / n
        with np.errstate(divide="ignore", invalid="ignore"):
            return np.where(k > 0, k * np.log(q / p), 0) + np.where(n - k > 0, (n - k) * np.log((1 - q) / (1 - p)), 0)

    g2 = 2 * (part(pos, n1, share) + part(neg, n0, share))
    odds = ((pos + 0.5) / (n1 - pos + 0.5)) / ((neg + 0.5) / (n0 - neg + 0.5))
    return np.sort(keys[(g2 >= MIN_G2) & (odds >= MIN_ODDS)])


def all_terms(texts: list) -> np.ndarray:
    """Ascending keys of every term of the texts."""
    keys = [np.unique(terms_of(pa.array(texts[a : a + 512], pa.string()))[0]) for a in range(0, len(texts), 512)]
    return np.unique(np.concatenate(keys)) if keys else np.zeros(0, U64)


def vectors(column, terms: np.ndarray):
    """(row, term number, count) of the selected terms in each text."""
    keys, rows, n = terms_of(column)
    if not len(terms):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64)
    marks = np.zeros(1 << 20, bool)
    marks[terms >> U64(44)] = True
    may = np.flatnonzero(marks[keys >> U64(44)])
    at = np.minimum(np.searchsorted(terms, keys[may]), len(terms) - 1)
    hit = terms[at] == keys[may]
    term, row, count = _pairs(at[hit].astype(U64), rows[may[hit]])
    return row, term.astype(np.int64), count


class BlockMaxIndex:
    """Distinct example vectors (unit length), their labels' counts, and the best weight of each term in each block."""

    def __init__(self, examples: list[tuple], block: int = BLOCK):
        """examples: (id, ((term, weight), ...), label); the anchor is term -1."""
        same: dict[tuple, list] = {}
        for i, v, y in sorted(examples, key=lambda e: (e[0] is None, e[0] or 0)):
            slot = same.setdefault(v, [0, 0, []])
            slot[0] += 1
            slot[1] += y
            if len(slot[2]) < 5:
                slot[2].append(i)
        vs = sorted(same, key=lambda v: (sorted(v, key=lambda tw: -tw[1])[:2], v))
        self.count = np.array([same[v][0] for v in vs])
        self.positive = np.array([same[v][1] for v in vs])
        self.ids = [same[v][2] for v in vs]
        self.block, self.n = block, len(vs)
        self.at = {v: i for i, v in enumerate(vs)}
        n_blocks = -(-self.n // block)
        self.post: dict[int, tuple] = {}
        self.best: dict[int, np.ndarray] = {}
        gathered: dict[int, list] = {}
        for i, v in enumerate(vs):
            for t, x in v:
                gathered.setdefault(t, []).append((i, x))
        for t, rows in gathered.items():
            idx, x = np.array([r[0] for r in rows]), np.array([r[1] for r in rows])
            best = np.zeros(n_blocks)
            np.maximum.at(best, idx // block, x)
            self.post[t] = (idx, x, np.searchsorted(idx, np.arange(n_blocks + 1) * block))
            self.best[t] = best

    def nearest(self, query: tuple, k: int, leave_out: int = -1, label: int = 0):
        """(vector numbers, cosines, examples, positives) of the nearest distinct vectors that hold k examples or more."""
        if not self.n:
            return np.zeros(0, int), np.zeros(0), np.zeros(0), np.zeros(0)
        bound = np.zeros(len(next(iter(self.best.values()))))
        for t, x in query:
            if t in self.best:
                bound += x * self.best[t]
        order = np.argsort(-bound, kind="stable")
        found_i, found_s, floor, opened = [], [], -1.0, 0
        while opened < len(order) and bound[order[opened]] >= floor - 1e-12:
            for b in order[opened : opened + 4].tolist():
                lo = b * self.block
                s = np.zeros(min(self.block, self.n - lo))
                for t, x in query:
                    if t in self.post:
                        idx, w, cut = self.post[t]
                        p, q = cut[b], cut[b + 1]
                        s[idx[p:q] - lo] += x * w[p:q]
                found_i.append(np.arange(lo, lo + len(s)))
                found_s.append(s)
            opened += 4
            i, s = np.concatenate(found_i), np.concatenate(found_s)
            top = np.lexsort((i, -s))
            have = np.cumsum(self.count[i[top]] - (i[top] == leave_out))
            need = int(np.searchsorted(have, k)) + 1
            if need <= len(top):
                floor = s[top[need - 1]]
                found_i, found_s = [i[top]], [s[top]]
        top = top[:need]
        i, s = i[top], np.minimum(s[top], 1.0)
        own = i == leave_out
        return i, s, self.count[i] - own, self.positive[i] - own * label

    def vote(self, query: tuple, k: int, leave_out: int = -1, label: int = 0):
        i, s, n, y = self.nearest(query, k, leave_out, label)
        w = 1.0 / (0.02 + (1.0 - s))
        total = float((w * n).sum())
        return (float((w * y).sum()) / total if total else 0.0), [self.ids[j][0] for j in i[:3].tolist()]


@dataclass
class Model:
    terms: np.ndarray
    idf: np.ndarray
    examples: list
    slope: tuple[float, float]
    neighbours: int


def _unit(terms, counts, idf) -> tuple:
    """Unit vector as a tuple of (term, weight), anchor first."""
    w = (1.0 + np.log(counts)) * idf[terms] if len(terms) else np.zeros(0)
    size = float(np.sqrt(ANCHOR**2 + (w * w).sum()))
    return ((-1, round(ANCHOR / size, 9)), *((int(t), round(float(x) / size, 9)) for t, x in zip(terms, w)))


def _units(column, terms, idf) -> list[tuple]:
    row, term, n = vectors(column, terms)
    cut = np.searchsorted(row, np.arange(len(column) + 1))
    return [_unit(term[a:b], n[a:b], idf) for a, b in zip(cut[:-1], cut[1:])]


def _logistic(x: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Slope and offset by Newton steps, with a small ridge."""
    a, b = 1.0, 0.0
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(a * x + b, -30, 30)))
        g = np.array([((p - y) * x).sum() + 1e-2 * a, (p - y).sum()])
        w = np.maximum(p * (1 - p), 1e-9)
        h = np.array([[(w * x * x).sum() + 1e-2, (w * x).sum()], [(w * x).sum(), w.sum() + 1e-9]])
        step = np.linalg.solve(h, g)
        a, b = a - step[0], b - step[1]
        if np.abs(step).max() < 1e-9:
            break
    return float(a), float(b)


def _logit(v):
    v = np.clip(v, 1e-4, 1 - 1e-4)
    return np.log(v / (1 - v))


def training_rows(labels: DataFrame) -> DataFrame:
    """Labelled rows outside the held-out fold (crc32 of the id modulo 4 is 2)."""
    return labels.where("doc_id is not null and toxic is not null").where(F.crc32(F.col("doc_id").cast("string")) % 4 != 2)


def fit(docs: DataFrame, labels: DataFrame, sample_rows: int = SAMPLE_ROWS, neighbours: int = NEIGHBOURS, every_term: bool = False) -> Model:
    """Model from the sample_rows labelled ids of least hash; document frequencies from all documents.

    every_term: vectors hold all terms of the examples, not only those that tell the label.  An id labelled more than
    once is toxic if any label says so; labelled ids without a document teach nothing; documents that repeat an id are
    examples each.  Without labels every score is low.
    """
    marked = labels.where("doc_id is not null and toxic is not null").groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    picked = common.smallest(marked, sample_rows, "doc_id", salt=7)
    rows = docs.select("doc_id", "text").join(F.broadcast(picked), "doc_id").orderBy("doc_id", "text").collect()
    y = np.array([int(r.toxic) for r in rows], np.int64)
    terms = all_terms([r.text for r in rows]) if every_term else select_terms([r.text for r in rows], y)

    def frequency(batches):
        df, n = np.zeros(len(terms), np.int64), 0
        for batch in batches:
            for a in range(0, batch.num_rows, 512):
                part = batch.column(0).slice(a, 512)
                n += len(part)
                df += np.bincount(vectors(part, terms)[1], minlength=len(terms))[: len(terms)]
        at = np.flatnonzero(df)
        yield pa.RecordBatch.from_arrays([pa.array(np.r_[-1, at], pa.int32()), pa.array(np.r_[n, df[at]], pa.int64())], names=["term", "n"])

    df = np.zeros(len(terms) + 1)
    for r in docs.select("text").mapInArrow(frequency, "term int, n long").groupBy("term").agg(F.sum("n").alias("n")).collect():
        df[r.term] = r.n
    idf = np.log((1 + df[-1]) / (1 + df[:-1])) + 1.0
    examples = []
    for a in range(0, len(rows), 512):
        part = rows[a : a + 512]
        units = _units(pa.array([r.text for r in part], pa.string()), terms, idf)
        examples += [(r.doc_id, u, int(r.toxic)) for r, u in zip(part, units)]
    index, votes, memo = BlockMaxIndex(examples), [], {}
    for _, u, label in examples:
        if (u, label) not in memo:
            memo[u, label] = index.vote(u, neighbours, index.at[u], label)[0]
        votes.append(memo[u, label])
    slope = _logistic(_logit(np.array(votes)), y) if len(rows) and 0 < y.sum() < len(y) else (1.0, 0.0)
    return Model(terms, idf, examples, slope, neighbours)


def score(docs: DataFrame, model: Model, threshold: float = THRESHOLD) -> DataFrame:
    """(doc_id, score, predicted, neighbours) for every input row, from its whole text alone.

    Null and empty texts hold only the anchor and get its neighbours' score.  Ties between neighbours go to the index
    order.  Repeated rows score alike.  Only doc_id and text are read.  An empty table gives an empty result.
    """
    a, b = model.slope
    held = docs.sparkSession.sparkContext.broadcast(model)  # bounded by the sample

    def run(batches):
        m = held.value
        index, memo = BlockMaxIndex(m.examples), {}
        for batch in batches:
            out, near = [], []
            for start in range(0, batch.num_rows, 512):
                for u in _units(batch.column(1).slice(start, 512), m.terms, m.idf):
                    if u not in memo:
                        if len(memo) > 200_000:
                            memo.clear()
                        v, who = index.vote(u, m.neighbours)
                        memo[u] = (float(1 / (1 + np.exp(-np.clip(a * _logit(v) + b, -30, 30)))), who)
                    out.append(memo[u][0])
                    near.append(memo[u][1])
            p = np.array(out)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(p, pa.float64()), pa.array((p >= threshold).astype(np.int32)), pa.array(near, pa.list_(pa.int64()))], names=["doc_id", "score", "predicted", "neighbours"])

    return docs.selectExpr("cast(doc_id as long) as doc_id", "cast(text as string) as text").mapInArrow(run, "doc_id long, score double, predicted int, neighbours array<long>")
