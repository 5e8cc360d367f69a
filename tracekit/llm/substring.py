"""Exact duplicate-passage removal by relative Lempel-Ziv parsing against an index of document blocks.

The corpus is dealt into blocks, and every block is a reference: its 20-word phrases, as (hash, first document, first
start), form one index over all blocks, cut into shards by hash.  A document is parsed left to right.  Where a phrase
occurs earlier, a factor starts and takes the longer of two matches: along the phrase's first place in the corpus, phrase
by phrase, and along its first place in the own block, word by word.  The parse goes on behind the factor, after a look
at its border: a phrase that starts inside the factor, reaches beyond it and occurs earlier starts the next factor.
Words outside all factors are literals and stay.

To keep the exchange small, only phrases whose minimal 8-word seed (winnowing: each 20-word phrase holds one) occurs
more than once in the corpus are looked up; equal phrases have equal seeds, so this loses none.  Within a block, equal
phrases are decided at once and only the first is sent, hence a passage that a third of all documents share costs one
row per block, not one per document.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracekit.llm import common
from tracekit.llm.textscan import U64, Words, grams, inside, pack, planes, release, unpack, unplanes

WINDOW, SEED = 20, 8
_BLOB = "bucket int, pid int, blob binary"
_NULL_ID = np.iinfo(np.int64).max
_NONE = U64(0xFFFFFFFFFFFFFFFF)


def _one(f):
    """Kernel of one group that leaves no freed memory behind; Spark reads its number of arguments."""

    def kernel(table: pa.Table) -> pa.Table:
        out = f(table)
        release()
        return out

    return kernel


def _two(f):
    def kernel(left: pa.Table, right: pa.Table) -> pa.Table:
        out = f(left, right)
        release()
        return out

    return kernel


def _bucket_of(keys: np.ndarray, n: int) -> np.ndarray:
    """Bucket of each 64-bit key, ascending with the key: its leading bits scaled to n."""
    return ((keys >> U64(32)) * U64(n) >> U64(32)).astype(np.int64)


def _slots(bucket: np.ndarray):
    """(bucket, slice) of the runs of an ascending bucket column: work and rows follow the keys, not the buckets."""
    at = np.flatnonzero(_first_of_runs(bucket)).tolist()
    return [(int(bucket[a]), slice(a, b)) for a, b in zip(at, [*at[1:], len(bucket)])]


def _sliding(x: np.ndarray, width: int, op) -> np.ndarray:
    """op over every run of `width` entries."""
    n, size, block = len(x) - width + 1, 1, x
    while size * 2 <= width:
        block = op(block[:-size], block[size:])
        size *= 2
    return op(block[:n], block[width - size : width - size + n])


class _Block:
    """Words and phrases of one document block, rows ordered by (doc_id, text); null ids last."""

    def __init__(self, table: pa.Table, window: int, seed: int):
        self.null = np.asarray(table["doc_id"].is_null().combine_chunks() if isinstance(table["doc_id"], pa.ChunkedArray) else table["doc_id"].is_null())
        ids = np.asarray(table["doc_id"].fill_null(_NULL_ID)).astype(np.int64)
        order = np.lexsort((self.null, ids))
        if len(order) and ((ids[order[1:]] == ids[order[:-1]]).any()):
            text = np.array(table["text"].fill_null("").to_pylist(), object)
            order = np.array(sorted(range(len(ids)), key=lambda i: (ids[i], bool(self.null[i]), text[i])), np.int64)
        self.table = table.take(pa.array(order))
        self.ids, self.null = ids[order], self.null[order]
        self.words = Words(self.table["text"])
        self.total = len(self.words.starts)
        self.window, self.seed = window, seed

    def seeds(self):
        """(seed of each window, window validity, positions of the selected seeds' hashes)."""
        k = self.window - self.seed + 1
        if self.total < self.window:
            return np.zeros(0, U64), np.zeros(0, bool), np.zeros(0, U64)
        g = grams(self.words.hash, self.seed, 0)
        ok = inside(self.words.ptr, self.window, self.total)
        low = _sliding(g, k, np.minimum)
        live = np.where(ok, low, U64(0))
        pad = np.zeros(k - 1, U64)
        most = _sliding(np.r_[pad, live, pad], k, np.maximum)
        return low, ok, g[(most == g) & (g != 0)]

    def phrases(self, at: np.ndarray):
        """Two hashes of the windows that start at the given words."""
        return tuple(grams(self.words.hash, self.window, w)[at] for w in (1, 2))


def _rows(pid: int, parts: list[tuple[int, bytes]]) -> pa.Table:
    return pa.table({"bucket": pa.array([b for b, _ in parts], pa.int32()), "pid": pa.array([pid] * len(parts), pa.int32()), "blob": pa.array([x for _, x in parts], pa.binary())})


def _pieces(keys: np.ndarray, n: int):
    """(bucket, slice) of ascending keys."""
    return _slots(_bucket_of(keys, n))


def _first_of_runs(*cols: np.ndarray) -> np.ndarray:
    new = np.ones(len(cols[0]), bool)
    if len(new):
        new[1:] = np.logical_or.reduce([c[1:] != c[:-1] for c in cols])
    return new


def _seed_fn(n: int, window: int, seed: int):
    def f(table: pa.Table) -> pa.Table:
        block = _Block(table, window, seed)
        keys = np.sort(block.seeds()[2])
        new = _first_of_runs(keys)
        second = np.r_[False, new[:-1]] & ~new if len(keys) else new  # one repeat is enough to tell
        keys = keys[new | second]
        return _rows(table["pid"][0].as_py(), [(b, pack(keys[s])) for b, s in _pieces(keys, n)])

    return f


def _repeated(table: pa.Table) -> pa.Table:
    """For each block, its seeds that occur twice or more anywhere."""
    pids, blobs = table["pid"].to_pylist(), [unpack(x) for x in table["blob"].to_pylist()]
    keys = np.sort(np.concatenate(blobs))
    twice = np.unique(keys[1:][keys[1:] == keys[:-1]])
    out = []
    for pid, own in zip(pids, blobs):
        own = own[_first_of_runs(own)]
        own = own[np.isin(own, twice, assume_unique=True)]
        if len(own):
            out.append((pid, pack(own)))
    return pa.table({"pid": pa.array([p for p, _ in out], pa.int32()), "blob": pa.array([x for _, x in out], pa.binary())})


def _member(x: np.ndarray, ascending: np.ndarray):
    """(position in ascending, found); a bitmap of leading bits settles most misses."""
    at, found = np.zeros(len(x), np.int64), np.zeros(len(x), bool)
    if len(ascending) and len(x):
        marks = np.zeros(1 << 22, bool)
        marks[ascending >> U64(42)] = True
        may = np.flatnonzero(marks[x >> U64(42)])
        at[may] = np.minimum(np.searchsorted(ascending, x[may]), len(ascending) - 1)
        found[may] = ascending[at[may]] == x[may]
    return at, found


def _phrase_fn(n: int, window: int, seed: int):
    def f(left: pa.Table, right: pa.Table) -> pa.Table:
        if not left.num_rows or not right.num_rows:
            return _rows(0, [])
        block = _Block(left, window, seed)
        low, ok, _ = block.seeds()
        at = np.flatnonzero(ok & _member(low, np.sort(np.concatenate([unpack(x) for x in right["blob"].to_pylist()])))[1])
        h1, h2 = block.phrases(at) if len(at) else (np.zeros(0, U64),) * 2
        order = np.lexsort((at, h2, h1))
        order = order[_first_of_runs(h1[order], h2[order])]
        at, h1, h2 = at[order], h1[order], h2[order]
        doc = np.searchsorted(block.words.ptr, at, side="right") - 1
        ids, start = block.ids[doc], (at - block.words.ptr[doc]).astype(np.uint32)
        parts = [(b, pack(h1[s]) + planes(h2[s]) + planes(ids[s]) + planes(start[s])) for b, s in _pieces(h1, n)]
        return _rows(left["pid"][0].as_py(), parts)

    return f


def _open(blob: bytes):
    n = len(blob) // 28
    return unpack(blob[: 8 * n]), unplanes(blob[8 * n : 16 * n], U64), unplanes(blob[16 * n : 24 * n], np.int64), unplanes(blob[24 * n :], np.uint32)


def _earliest(table: pa.Table) -> pa.Table:
    """For each block, its phrases that another block holds earlier, with that first place."""
    pids = np.array(table["pid"].to_pylist(), np.int32)
    parts = [_open(x) for x in table["blob"].to_pylist()]
    pid = np.repeat(pids, [len(p[0]) for p in parts])
    h1, h2, ids, start = (np.concatenate(c) for c in zip(*parts))
    order = np.lexsort((pid, ids, h2, h1))
    pid, h1, h2, ids, start = pid[order], h1[order], h2[order], ids[order], start[order]
    new = _first_of_runs(h1, h2)
    first = np.flatnonzero(new)[np.cumsum(new) - 1] if len(new) else np.zeros(0, np.int64)
    later = np.flatnonzero(~new)
    later = later[np.argsort(pid[later], kind="stable")]
    out = []
    for p, s in zip(*np.unique(pid[later], return_index=True)):
        own = later[s : s + int((pid[later] == p).sum())]
        out.append((int(p), pack(h1[own]) + planes(h2[own]) + planes(ids[first[own]]) + planes(start[first[own]])))
    return pa.table({"pid": pa.array([p for p, _ in out], pa.int32()), "blob": pa.array([x for _, x in out], pa.binary())})


def _place(h1: np.ndarray, h2: np.ndarray, f1: np.ndarray, f2: np.ndarray):
    """(position, found) of each hash pair among ascending pairs."""
    at, end = np.searchsorted(f1, h1, "left"), np.searchsorted(f1, h1, "right")
    found = np.zeros(len(h1), bool)
    while (open_ := np.flatnonzero(~found & (at < end))).size:
        found[open_] = f2[at[open_]] == h2[open_]
        at[open_] += ~found[open_]
    return np.minimum(at, max(len(f1) - 1, 0)), found


def _matches(block: _Block, found: tuple):
    """Every phrase of the block that occurs earlier: (word it starts at, source id, source start, word at which the
    block has it first or -1), ascending.
    """
    none = (np.zeros(0, np.int64),) * 4
    low, ok, keys = block.seeds()
    if not len(low):
        return none
    keys = np.sort(keys)
    own = np.unique(keys[1:][keys[1:] == keys[:-1]])  # a phrase that occurs twice in the block has such a seed
    h1 = grams(block.words.hash, block.window, 1)
    f1, f2, fid, fat = found
    o = np.lexsort((f2, f1))
    f1, f2, fid, fat = f1[o], f2[o], fid[o], fat[o]
    at = np.flatnonzero(ok & (_member(low, own)[1] | _member(h1, f1)[1]))
    if not len(at):
        return none
    h1, h2 = h1[at], grams(block.words.hash, block.window, 2)[at]
    order = np.lexsort((at, h2, h1))
    new = _first_of_runs(h1[order], h2[order])
    first = np.empty(len(at), np.int64)
    first[order] = at[order[np.flatnonzero(new)]][np.cumsum(new) - 1]
    doc = np.searchsorted(block.words.ptr, first, side="right") - 1
    src, src_at = block.ids[doc].copy(), first - block.words.ptr[doc]
    pos, there = _place(h1, h2, f1, f2)
    src[there], src_at[there] = fid[pos[there]], fat[pos[there]]
    hit = there | (first < at)
    return at[hit], src[hit], src_at[hit], np.where(first < at, first, -1)[hit]


def parse(block: _Block, found: tuple) -> tuple[np.ndarray, list]:
    """(covered words, factors): factors are (row, first word, words, source id, source start), left to right."""
    at, src, src_at, own = _matches(block, found)
    w, width, factors = block.words, block.window, []
    covered = np.zeros(block.total + 1, np.int32)
    if not len(at):
        return covered[:-1] > 0, factors
    doc = np.searchsorted(w.ptr, at, side="right") - 1
    near = (at[1:] == at[:-1] + 1) & (doc[1:] == doc[:-1])

    def ends(go_on):
        """Last match of the unbroken run that each match is in."""
        stop = np.flatnonzero(np.r_[~go_on, True])
        return stop[np.searchsorted(stop, np.arange(len(at)))]

    reach = at[ends(near)] + width  # words up to here lie in phrases that all occur earlier
    along = at[ends(near & (src[1:] == src[:-1]) & (src_at[1:] == src_at[:-1] + 1))] + width
    i, spans = 0, []
    while i < len(at):
        p, end, place = int(at[i]), int(along[i]), (int(src[i]), int(src_at[i]))
        if own[i] >= 0 and end < reach[i]:
            o = int(own[i])
            d = int(np.searchsorted(w.ptr, o, side="right")) - 1
            most = min(int(reach[i]) - p, int(w.ptr[d + 1]) - o)
            differ = np.flatnonzero(w.hash[p : p + most] != w.hash[o : o + most])
            if p + (size := int(differ[0]) if len(differ) else most) > end:
                end, place = p + size, (int(block.ids[d]), o - int(w.ptr[d]))
        row = int(doc[i])
        factors.append((row, p - int(w.ptr[row]), end - p, *place))
        spans.append((p, end))
        i = int(np.searchsorted(at, end - width + 1))  # the first phrase that reaches beyond the factor
    a, b = np.array(spans).T
    np.add.at(covered, a, 1)
    np.add.at(covered, b, -1)
    return np.cumsum(covered[:-1]) > 0, factors


def _result_fn(window: int, seed: int, carry: bool):
    def f(left: pa.Table, right: pa.Table) -> pa.Table:
        block = _Block(left, window, seed)
        found = [_open(x) for x in right["blob"].to_pylist()]
        found = tuple(np.concatenate(c) for c in zip(*found)) if found else (np.zeros(0, U64),) * 4
        covered, factors = parse(block, found)
        w, spans = block.words, {}
        for row, start, size, src, src_at in factors:
            spans.setdefault(row, []).append({"start": start, "words": size, "source_id": src, "source_start": src_at})
        total = np.r_[0, np.cumsum(covered)] if len(covered) else np.zeros(1, np.int64)
        removed = total[w.ptr[1:]] - total[w.ptr[:-1]]
        digest, text = [], []
        raw, given = memoryview(np.ascontiguousarray(w.data)), block.table["text"].to_pylist()
        for i in range(w.rows):
            a, b = w.ptr[i], w.ptr[i + 1]
            if not removed[i]:
                kept = b" ".join(bytes(raw[w.offs[i] : w.offs[i + 1]]).split())
                text.append(given[i])
            else:
                keep = np.flatnonzero(~covered[a:b]) + a
                runs = np.split(keep, np.flatnonzero(np.diff(keep) > 1) + 1) if len(keep) else []
                pieces = [bytes(raw[w.starts[r[0]] : w.ends[r[-1]]]) for r in runs]
                kept = b" ".join(b" ".join(p.split()) for p in pieces)
                text.append(b" ".join(pieces).decode())
            digest.append(hashlib.sha256(kept).hexdigest())
        out = pa.table({
            "doc_id": pa.array(block.ids, pa.int64(), mask=block.null), "n_words": pa.array(w.counts(), pa.int64()), "n_removed": pa.array(removed, pa.int64()),
            "kept_sha256": pa.array(digest, pa.string()), "kept_text": pa.array(text, pa.string()),
            "factors": pa.array([spans.get(i, []) for i in range(w.rows)], _FACTORS),
        })
        return out.append_column("rest", block.table["rest"]) if carry else out

    return f


_FACTOR = pa.struct([("start", pa.int64()), ("words", pa.int64()), ("source_id", pa.int64()), ("source_start", pa.int64())])
_FACTORS = pa.list_(_FACTOR)
_RESULT_DDL = "doc_id long, n_words long, n_removed long, kept_sha256 string, kept_text string, factors array<struct<start:long,words:long,source_id:long,source_start:long>>"


def remove_repeats(docs: DataFrame, window: int = WINDOW, seed: int = SEED, n_blocks: int | None = None) -> DataFrame:
    """One row per input row: words, removed words, digest and text of what is kept, and the factors.

    A word goes if some window of `window` words that covers it also starts earlier: in a row of smaller doc_id, or
    further left in the same row.  Null or blank text: no words, digest of the empty string, text unchanged.  Texts
    without removals are unchanged; in others, kept passages keep their inner white space and are joined by a blank.
    Null ids count as last; rows that repeat an id are ordered by text, so one of two equal rows stays whole.  Other
    columns are not read, so their names cannot clash.  An empty table gives an empty result.
    """
    return _parsed(docs, window, seed, n_blocks, [])


def _parsed(docs: DataFrame, window: int, seed: int, n_blocks: int | None, extra: list) -> DataFrame:
    dealt = common.blocks(docs, n_blocks or common.block_count(docs), extra=extra)
    n = n_blocks or common.shard_count(docs)
    by_pid = dealt.groupBy("pid")
    seeds = by_pid.applyInArrow(_one(_seed_fn(n, window, seed)), _BLOB)
    live = seeds.groupBy("bucket").applyInArrow(_one(_repeated), "pid int, blob binary")
    phrases = by_pid.cogroup(live.groupBy("pid")).applyInArrow(_two(_phrase_fn(n, window, seed)), _BLOB)
    later = phrases.groupBy("bucket").applyInArrow(_one(_earliest), "pid int, blob binary")
    kept = f", rest {dealt.schema['rest'].dataType.simpleString()}" if extra else ""
    return by_pid.cogroup(later.groupBy("pid")).applyInArrow(_two(_result_fn(window, seed, bool(extra))), _RESULT_DDL + kept)


def cut_text(docs: DataFrame, window: int = WINDOW, seed: int = SEED, n_blocks: int | None = None) -> DataFrame:
    """The input rows with repeated passages cut out of their texts; rows that lose every word go.

    All other columns come through unchanged, whatever their names; rows without words stay.
    """
    rest = F.struct(*[F.col(f"`{c}`") for c in docs.columns if c != "text"]).alias("rest")
    out = _parsed(docs, window, seed, n_blocks, [rest]).where("n_words = 0 or n_removed < n_words")
    return out.select([F.col("kept_text").alias("text") if c == "text" else F.col("rest")[c].alias(c) for c in docs.columns])
