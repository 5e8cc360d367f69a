"""Benchmark decontamination: one Aho-Corasick automaton over normalised test items, one scan of each text.

Text is lowered in A-Z and every byte outside digits, letters and non-ASCII becomes a blank, byte for byte, so places
in the normalised text are places in the original.  The automaton holds every run of ten item words (or the whole of a
shorter item) as a sequence of word numbers; words that no item has are number 0, which no run holds.
"""

from __future__ import annotations

import hashlib
import re

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracekit.llm import common

WINDOW = 10
#: Memory of one automaton at most, at NODE_BYTES a node; each item word starts a run of up to ten nodes.  A larger
#: benchmark is scanned by several, one after the other.
AUTOMATON_BYTES, NODE_BYTES = 192 << 20, 64
_MAP = bytes(c + 32 if 65 <= c <= 90 else c if 48 <= c <= 57 or 97 <= c <= 122 or c >= 128 else 32 for c in range(256))
_WORD = re.compile(rb"[^ ]+")


def normal_words(text: str | None) -> list[bytes]:
    return (text or "").encode().translate(_MAP).split()


class Items:
    """Automaton over word numbers.  Values: (words in the run, item ids)."""

    def __init__(self, items, window: int = WINDOW):
        self.number: dict[bytes, int] = {}
        found: dict[tuple, set] = {}
        for item, text in items:
            words = [self.number.setdefault(w, len(self.number) + 1) for w in normal_words(text)]
            k = min(window, len(words))
            for i in range(len(words) - k + 1 if k else 0):
                found.setdefault(tuple(words[i : i + k]), set()).add(str(item))
        self.automaton = ahocorasick.Automaton(ahocorasick.STORE_ANY, ahocorasick.KEY_SEQUENCE)
        for key, ids in found.items():
            self.automaton.add_word(key, (len(key), tuple(ids)))
        if found:
            self.automaton.make_automaton()
        self.some = bool(found)


def scan(text: str | None, known: Items) -> tuple[int, set, set]:
    """(words, items, {(first word, words)} of every hit)."""
    words = normal_words(text)
    items, hits = set(), set()
    if words and known.some:
        number = known.number.get
        for end, (k, ids) in known.automaton.iter(tuple([number(w, 0) for w in words])):
            hits.add((end - k + 1, k))
            items.update(ids)
    return len(words), items, hits


def _spans(text: str, hits) -> list[dict]:
    """Merged hits as character ranges of the original text."""
    raw = text.encode()
    at = [m.span() for m in _WORD.finditer(raw.translate(_MAP))]
    merged: list[list[int]] = []
    for first, k in sorted(hits):
        if merged and first <= merged[-1][1]:
            merged[-1][1] = max(merged[-1][1], first + k)
        else:
            merged.append([first, first + k])
    return [{"start": len(raw[: at[a][0]].decode()), "end": len(raw[: at[b - 1][1]].decode())} for a, b in merged]


_DDL = "doc_id long, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean, spans array<struct<start:long,end:long>>"
_SCHEMA = pa.schema([("doc_id", pa.int64()), ("n_words", pa.int64()), ("n_hit", pa.int64()), ("n_items", pa.int64()), ("items_sha256", pa.string()), ("contaminated", pa.bool_()), ("spans", pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())])))])
_STATE = "doc_id long, text string, items array<string>, hits array<long>"
_STATE_SCHEMA = pa.schema([("doc_id", pa.int64()), ("text", pa.string()), ("items", pa.list_(pa.string())), ("hits", pa.list_(pa.int64()))])


def _report(doc_ids, texts, found) -> pa.RecordBatch:
    out = {k: [] for k in _SCHEMA.names[1:]}
    for text, (n, items, hits) in zip(texts, found):
        hit = upto = 0
        for first, k in sorted(hits):
            hit += max(0, first + k - max(first, upto))
            upto = max(upto, first + k)
        for name, value in zip(out, (n, hit, len(items), hashlib.sha256(",".join(sorted(items)).encode()).hexdigest(), hit > 0, _spans(text, hits) if hits else [])):
            out[name].append(value)
    return pa.RecordBatch.from_pydict({"doc_id": doc_ids} | out, schema=_SCHEMA)


def _parts(benchmark: DataFrame, window: int, automaton_bytes: int):
    """(last or not, items) of parts whose automata have about automaton_bytes each, one part at a time."""
    items = benchmark.selectExpr("cast(item_id as string) as item_id", "cast(text as string) as text")
    words = items.agg(F.sum(F.regexp_count("text", F.lit(r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+")).cast("long"))).first()[0] or 0
    n = max(1, -(-words * window * NODE_BYTES // automaton_bytes))
    for g in range(n):
        part = items if n == 1 else items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(n)) == g)
        yield g == n - 1, [tuple(r) for r in part.collect()]


def find_leaks(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, automaton_bytes: int = AUTOMATON_BYTES) -> DataFrame:
    """One row per input row: words, hit words, items whose windows occur, their digest, the verdict and hit ranges.

    Null or empty text has no words and no hits; items without words are ignored; items of equal text all count.
    Texts are scanned whole, once.  Either table may be empty.  Only doc_id, text and item_id, text are read.  The
    benchmark's words are counted: beyond what an automaton of `automaton_bytes` holds, its items are dealt into parts, and
    the documents, with what they have hit so far, pass through one automaton after the other.
    """
    context = docs.sparkSession.sparkContext
    state = docs.selectExpr("cast(doc_id as long) as doc_id", "cast(text as string) as text", "cast(array() as array<string>) as items", "cast(array() as array<long>) as hits")
    for final, items in _parts(benchmark, window, automaton_bytes):
        held = context.broadcast(items)

        def run(batches, held=held, final=final):
            automaton = Items(held.value, window)
            for batch in batches:
                ids, texts, before, spots = (batch.column(i) for i in range(4))
                texts, found = texts.to_pylist(), []
                for text, had, at in zip(texts, before.to_pylist(), spots.to_pylist()):
                    n, items, hits = scan(text, automaton)
                    found.append((n, items | set(had), hits | set(zip(at[::2], at[1::2]))))
                if final:
                    yield _report(ids, texts, found)
                else:
                    yield pa.RecordBatch.from_arrays([ids, batch.column(1), pa.array([sorted(x[1]) for x in found], pa.list_(pa.string())), pa.array([[v for h in sorted(x[2]) for v in h] for x in found], pa.list_(pa.int64()))], schema=_STATE_SCHEMA)

        state = state.mapInArrow(run, _DDL if final else _STATE)
        if not final:
            state = common.cut(state)
            held.unpersist()
    return state


def drop_leaks(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, automaton_bytes: int = AUTOMATON_BYTES) -> DataFrame:
    """The input rows without a hit, all columns kept; each row is judged by its own text, in place.

    Null and empty texts stay; repeated rows are judged alike; either table may be empty; columns may have any name.
    """
    at = docs.columns.index("text")
    for final, items in _parts(benchmark, window, automaton_bytes):
        held = docs.sparkSession.sparkContext.broadcast(items)

        def run(batches, held=held):
            automaton = Items(held.value, window)
            for batch in batches:
                yield batch.filter(pa.array([not scan(t, automaton)[2] for t in batch.column(at).to_pylist()], pa.bool_()))

        docs = docs.mapInArrow(run, docs.schema)
        if not final:
            docs = common.cut(docs)
            held.unpersist()
    return docs
