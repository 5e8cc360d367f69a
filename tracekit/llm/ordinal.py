"""Quality by ordinal cumulative-link regression on graded ratings.

P(grade > j | text) = sigmoid(w . x - t_j) with one shared weight vector over hashed words and byte trigrams and
ordered thresholds t_0 < t_1 < ...; from it the expected grade and every tail probability.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracekit.llm import common
from tracekit.llm.textscan import FOLDED, U64, Words, row_slices

WORD_BITS, GRAM_BITS = 17, 15
#: Rated documents that the model is fitted on.
SAMPLE_ROWS = 6000
_SIZE = (1 << WORD_BITS) + (1 << GRAM_BITS)


@dataclass
class Model:
    weights: np.ndarray  # float32, hashed words first
    thresholds: np.ndarray


def _features(column):
    """(cell, row, value) of all features: words by 1/sqrt(words), trigrams within the row's own bytes by 8/bytes."""
    w = Words(column, FOLDED)
    n = w.counts()
    doc = w.doc_of_word()
    cells, rows, values = [(w.hash >> U64(64 - WORD_BITS)).astype(np.int64)], [doc], [1.0 / np.sqrt(np.maximum(n, 1))[doc]]
    size = np.diff(w.offs)
    if len(w.data) > 2:
        d = w.data.astype(np.uint32)
        g = ((d[:-2] * np.uint32(0x9E3779B1) ^ d[1:-1] * np.uint32(0x85EBCA77) ^ d[2:] * np.uint32(0xC2B2AE3D)) * np.uint32(0x27D4EB2F)) >> np.uint32(32 - GRAM_BITS)
        row = np.repeat(np.arange(w.rows), size)[: len(g)]
        own = np.arange(2, len(g) + 2) < w.offs[row + 1]
        g, row = g[own], row[own]
        cells.append(g.astype(np.int64) + (1 << WORD_BITS))
        rows.append(row)
        values.append((8.0 / np.maximum(size, 1))[row])
    return np.concatenate(cells), np.concatenate(rows), np.concatenate(values).astype(np.float32)


def scores(column, model: Model) -> np.ndarray:
    """Linear scores; a row's score depends on its own text only."""
    out = np.zeros(len(column))
    for a, k in row_slices(column):
        cell, row, value = _features(column.slice(a, k))
        if len(cell):
            out[a : a + k] = np.bincount(row, model.weights[cell] * value, minlength=k)
    return out


def tails(score: np.ndarray, model: Model) -> np.ndarray:
    return 1.0 / (1.0 + np.exp(np.clip(model.thresholds[None, :] - score[:, None], -40, 40)))


def fit_local(texts: list, grades: np.ndarray, levels: int, rounds: int = 120, rate: float = 0.05, ridge: float = 1e-4) -> Model:
    """Full-batch Adam on the cumulative-link likelihood."""
    grades = np.asarray(grades)
    cells, rows, values = [], [], []
    column = pa.array(texts, pa.large_string())
    for a, k in row_slices(column):
        cell, row, value = _features(column.slice(a, k))
        key, at = np.unique(row * _SIZE + cell, return_inverse=True)
        cells.append((key % _SIZE).astype(np.int32))
        rows.append((key // _SIZE + a).astype(np.int32))
        values.append(np.bincount(at, value).astype(np.float32))
    cell, row, value = (np.concatenate(x) if x else np.zeros(0, np.float32) for x in (cells, rows, values))
    n = max(1, len(texts))
    above = np.array([max(1e-3, min(1 - 1e-3, (grades > j).mean() if len(grades) else 0.5)) for j in range(levels - 1)])
    t = -np.log(above / (1 - above))
    theta = np.r_[t[0], np.log(np.maximum(np.diff(t), 1e-2))]  # first threshold and log gaps keep them ordered
    w = np.zeros(_SIZE, np.float32)
    m, v, mt, vt = np.zeros_like(w), np.zeros_like(w), np.zeros_like(theta), np.zeros_like(theta)
    for step in range(1, rounds + 1):
        t = theta[0] + np.r_[0.0, np.cumsum(np.exp(theta[1:]))]
        s = np.bincount(row, w[cell] * value, minlength=n)[:n] if len(cell) else np.zeros(n)
        p = 1 / (1 + np.exp(np.clip(t[None, :] - s[:, None], -40, 40)))
        edge = np.c_[np.ones(n), p, np.zeros(n)]
        slope = np.c_[np.zeros(n), p * (1 - p), np.zeros(n)]
        if not len(grades):
            break
        i = np.arange(n)
        prob = np.maximum(edge[i, grades] - edge[i, grades + 1], 1e-9)
        ds = (slope[i, grades] - slope[i, grades + 1]) / prob
        dt = np.zeros((n, levels + 1))
        dt[i, grades] -= slope[i, grades] / prob
        dt[i, grades + 1] += slope[i, grades + 1] / prob
        dt = dt[:, 1:-1].mean(0)
        gap = np.exp(theta[1:])
        gt = -np.r_[dt.sum(), [dt[j + 1 :].sum() * gap[j] for j in range(len(gap))]]
        g = -np.bincount(cell, value * ds[row].astype(np.float32), minlength=_SIZE).astype(np.float32) / n + ridge * w
        for x, grad, a, b in ((w, g, m, v), (theta, gt, mt, vt)):
            a += 0.1 * (grad - a)
            b += 0.01 * (grad * grad - b)
            x -= rate * (a / (1 - 0.9**step)) / (np.sqrt(b / (1 - 0.99**step)) + 1e-8)
    return Model(w, theta[0] + np.r_[0.0, np.cumsum(np.exp(theta[1:]))])


def fit(docs: DataFrame, ratings: DataFrame, levels: int, sample_rows: int = SAMPLE_ROWS) -> Model:
    """ratings: (doc_id, grade 0..levels-1); the sample_rows ids of least hash are used.

    Null ids and grades are left out; an id rated more than once counts with its lowest grade; rated ids without a
    document teach nothing; documents that repeat an id are examples each, null texts count as empty.  Without ratings
    all weights are zero.  Other columns are not read.
    """
    rated = ratings.where("doc_id is not null and grade is not null").groupBy("doc_id").agg(F.min("grade").alias("grade"))
    picked = common.smallest(rated, sample_rows, "doc_id")
    rows = docs.select("doc_id", "text").join(F.broadcast(picked), "doc_id").orderBy("doc_id", "text").collect()
    return fit_local([r.text for r in rows], np.array([r.grade for r in rows], int), levels)


def grade(docs: DataFrame, model: Model, min_tail: float = 0.5, level: int = 0) -> DataFrame:
    """(doc_id, expected_grade, tails, kept) for every input row: kept if P(grade > level) >= min_tail.

    Whole texts; null counts as empty, which scores by the thresholds alone.  Repeated rows score alike.  Only doc_id
    and text are read.  An empty table gives an empty result.
    """

    def run(batches):
        for batch in batches:
            p = tails(scores(batch.column(1), model), model)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(p.sum(1)), pa.array(p.tolist(), pa.list_(pa.float64())), pa.array(p[:, level] >= min_tail)], names=["doc_id", "expected_grade", "tails", "kept"])

    return docs.selectExpr("cast(doc_id as long) as doc_id", "cast(text as string) as text").mapInArrow(run, "doc_id long, expected_grade double, tails array<double>, kept boolean")
