"""Language identification by Bayesian evidence fusion.

Evidence: tempered byte-trigram likelihoods of the whole text (naive Bayes, fitted on a bounded labelled sample), with
one more class `und` for text that chance or its letters' frequencies explain better than all known
languages together, the declared markup language (its confusion with the text's language, counted over all rows), and a prior per host that is
smoothed towards its domain, that towards its address suffix, that towards all rows.  The counts come from one grouped
aggregation over all rows; a row's own share is taken out of its prior.
"""

import re
from collections.abc import Iterator
from dataclasses import dataclass
from html import unescape

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tracekit.llm import common
from tracekit.llm.textscan import buffer_of, release, row_slices

BITS = 15
#: Labelled rows that the trigram model is fitted on.
SAMPLE_ROWS = 3000
#: A text's trigrams weigh as this many independent ones at most.
EVIDENCE = 40.0
SMOOTHING = 5.0
#: Hosts up to which their priors are sent whole to every task; beyond, they are joined by an exchange in which each host
#: is dealt over SALTS keys.
BROADCAST_HOSTS, SALTS = 50_000, 64
OTHER = "und"
_FOLD = np.array([c + 32 if 65 <= c <= 90 else c if 97 <= c <= 122 or c >= 128 else 32 for c in range(256)], np.uint32)
_TAG = re.compile(r"<(!--|(?:script|style)\b)?", re.I)


@dataclass
class Model:
    langs: list[str]  # the last is OTHER
    logp: np.ndarray  # language x bucket, float32; the last row is the mean of all languages
    letters: np.ndarray  # log frequency of each folded byte over all languages


def _trigrams(data: np.ndarray, offs: np.ndarray):
    """(bucket, three folded bytes) of the trigram that starts at each byte.  Every row ends as if two blanks followed;
    trigrams that begin with two blanks tell nothing and have the bucket past the last.
    """
    a = _FOLD[data]
    b, c = np.full_like(a, 32), np.full_like(a, 32)
    b[:-1], c[:-2] = a[1:], a[2:]
    size = np.diff(offs)
    b[offs[1:][size > 0] - 1] = 32
    c[offs[1:][size > 0] - 1] = 32
    c[offs[1:][size > 1] - 2] = 32
    cell = ((a * np.uint32(0x9E3779B1) ^ b * np.uint32(0x85EBCA77) ^ c * np.uint32(0xC2B2AE3D)) * np.uint32(0x27D4EB2F)) >> np.uint32(32 - BITS)
    cell[(a == 32) & (b == 32)] = 1 << BITS
    return cell, (a, b, c)


def fit(docs: DataFrame, sample_rows: int = SAMPLE_ROWS) -> Model:
    """Trigram model from the sample_rows rows with a lang whose ids have the least hash.

    Null lang rows teach nothing, null texts count as empty; rows that repeat an id stand in order of their texts.
    Without rows only `und` is known.  Only doc_id, lang and text are read.
    """
    rated = docs.where("lang is not null").select("doc_id", "lang", "text")
    picked = common.smallest(rated, sample_rows, "doc_id", "lang").collect()
    langs = sorted({r.lang for r in picked} - {OTHER})
    counts = np.full((len(langs) + 1, 1 << BITS), 0.1)
    letters = np.ones(256)
    for r in picked:
        data = np.frombuffer((r.text or "").encode(), np.uint8)
        if len(data) and r.lang != OTHER:
            cell, _ = _trigrams(data, np.array([0, len(data)]))
            counts[langs.index(r.lang)] += np.bincount(cell, minlength=(1 << BITS) + 1)[:-1]
            letters += np.bincount(_FOLD[data], minlength=256)
    p = counts / counts.sum(1, keepdims=True)
    p[-1] = p[: max(1, len(langs))].mean(0)
    return Model([*langs, OTHER], np.log(p).astype(np.float32), np.log(letters / letters.sum()).astype(np.float32))


def likelihoods(column, model: Model) -> tuple[np.ndarray, np.ndarray]:
    """(rows x languages tempered log-likelihood, letters of each row); a row's values depend on its own text only."""
    out, size = np.zeros((len(column), len(model.langs))), np.zeros(len(column))
    tables = np.c_[model.logp, np.zeros(len(model.logp), np.float32)]
    for a, k in row_slices(column, 1 << 18):
        data, offs = buffer_of(column.slice(a, k))
        if not len(data):
            continue
        cell, folded = _trigrams(data, offs)
        live = np.flatnonzero(np.diff(offs))
        first, counts = offs[live], cell != 1 << BITS
        ll = np.stack([np.add.reduceat(t[cell], first, dtype=np.float64) for t in tables], 1)
        chance = np.maximum(model.letters[folded[0]] + model.letters[folded[1]] + model.letters[folded[2]], np.float32(-BITS * np.log(2.0)))
        other = np.add.reduceat(chance * counts, first, dtype=np.float64)
        ll[:, -1] = np.where(other > ll[:, -1], other, -np.inf)  # a text of several known languages is not OTHER
        size[a + live] = np.add.reduceat(folded[0] != 32, first, dtype=np.int64)
        out[a + live] = ll * np.minimum(1.0, EVIDENCE / np.maximum(np.add.reduceat(counts, first, dtype=np.int64), 1))[:, None]
    if len(model.langs) == 1:
        out[:] = 0.0
    return out, size


def _softmax(x: np.ndarray) -> np.ndarray:
    e = np.exp(x - x.max(1, keepdims=True))
    return e / e.sum(1, keepdims=True)


def plain(html: str) -> str:
    """The page's text: comments, scripts, styles and tags become blanks, character references characters.  One pass; what is left open runs to the end of
    the page (comments, scripts, styles) or stays as text (a lone `<`).
    """
    out, at, low = [], 0, None
    while (tag := _TAG.search(html, at)) is not None:
        start, kind = tag.start(), (tag.group(1) or "").lower()
        out.append(html[at:start])
        if kind == "!--":
            end = html.find("-->", start + 4)
            at = len(html) if end < 0 else end + 3
        elif kind:
            low = html.lower() if low is None else low
            low = low if len(low) == len(html) else html
            end = low.find(f"</{kind}", start)
            end = low.find(">", end) if end >= 0 else -1
            at = len(html) if end < 0 else end + 1
        else:
            end = html.find(">", start)
            if end < 0:
                at = start
                break
            at = end + 1
        out.append(" ")
    return unescape("".join(out) + html[at:])


def _plain(html) -> pa.Array:
    return pa.array([plain(t) if t else "" for t in html.to_pylist()], pa.large_string())


def primary(tag: str | None, langs: list[str]) -> int:
    """Index of a declared tag's primary language; one past the known ones for others, two for none."""
    tag = re.split("[-_]", (tag or "").strip().lower())[0]
    return langs.index(tag) if tag in langs else len(langs) + (1 if not tag else 0)


def _evidence_columns(df: DataFrame, url, declared) -> DataFrame:
    host = F.lower(F.regexp_extract(F.coalesce(url, F.lit("")), r"^(?:[a-zA-Z][a-zA-Z0-9+.-]*://)?(?:[^/?#@]*@)?([^/?#:@]*)", 1))
    return df.withColumn("_host", host).withColumn("_declared", declared)


def _counts(df: DataFrame, model: Model, text: str, html: bool) -> tuple[DataFrame, np.ndarray]:
    """(host, domain, suffix, counts of each level and overall), declared-by-language counts."""
    n = len(model.langs)

    def run(batches):
        hosts: dict = {}
        said = np.zeros((n + 2, n))
        for batch in batches:
            col = _plain(batch.column(2)) if html else batch.column(2)
            ll, size = likelihoods(col, model)
            r = _softmax(ll) * (size > 0)[:, None]
            for h, d, x in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), r):
                hosts[h] = hosts[h] + x if h in hosts else x
                said[primary(d, model.langs)] += x
        rows = [(0, h, v.tolist()) for h, v in hosts.items()] + [(1, str(i), v.tolist()) for i, v in enumerate(said)]
        for a in range(0, len(rows), 10_000):
            kind, key, value = zip(*rows[a : a + 10_000])
            yield pa.RecordBatch.from_arrays([pa.array(kind, pa.int32()), pa.array(key, pa.string()), pa.array(value, pa.list_(pa.float64()))], names=["kind", "key", "c"])
        release()

    sums = [F.sum(F.round(F.col("c")[i] * 1e6).cast("long")) for i in range(n)]  # whole numbers: any order gives the same sum
    seen = common.cut(df.select("_host", "_declared", text).mapInArrow(run, "kind int, key string, c array<double>").groupBy("kind", "key").agg(F.array(*sums).alias("c")))
    said = np.zeros((n + 2, n))
    for r in seen.where("kind = 1").collect():
        said[int(r.key)] = np.array(r.c) / 1e6
    host = seen.where("kind = 0").select(F.col("key").alias("host"), F.col("c").alias("c_host"))
    host = host.withColumn("domain", F.substring_index("host", ".", -2)).withColumn("suffix", F.substring_index("host", ".", -1))
    host = host.withColumn("_salt", F.pmod(F.xxhash64("host"), F.lit(SALTS)))  # a suffix may hold most hosts
    for level in ("domain", "suffix"):
        part = host.groupBy(level).agg(F.array(*[F.sum(F.col("c_host")[i]) for i in range(n)]).alias(f"c_{level}"))
        host = host.join(part.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1)))), [level, "_salt"])
    return host.select("host", "c_host", "c_domain", "c_suffix"), said


def identify(df: DataFrame, model: Model, url, declared, text: str = "text", html: bool = False, keep: list[str] | None = None) -> DataFrame:
    """The kept columns and lang, confidence, text_lang, host_lang for every row.

    lang is null (confidence 0) where the text has no letter: no evidence about its own language.  Null urls share one
    host; null or unknown declared tags are evidence of their own kind.  Texts are read whole.  Ties go to the first
    language by name.  `und` is text in none of the fitted languages.  A row's result does not depend on rows beside it,
    but for the priors counted over all.  New columns replace kept ones of the same name.  An empty table gives an empty result.
    """
    n, langs = len(model.langs), model.langs
    df = _evidence_columns(df, url, declared)
    host, said = _counts(df, model, text, html)
    total = said.sum(0)
    base = (total + 1.0) / (total.sum() + n)
    told = np.log((said + 0.5) / (said.sum(0, keepdims=True) + 0.5 * (n + 2)))
    on = F.col("_host") == F.col("host")
    if host.count() <= BROADCAST_HOSTS:
        host = F.broadcast(host)
    else:  # a host may hold a third of all rows
        df = df.withColumn("_salt", F.pmod(F.xxhash64(text), F.lit(SALTS)).cast("int"))
        host = host.withColumn("_piece", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        on = on & (F.col("_salt") == F.col("_piece"))
    keep = [c for c in (keep or df.columns) if c not in ("lang", "confidence", "text_lang", "host_lang", "_host", "_declared", "_salt", "_text")]
    salt = ["_salt"] if "_salt" in df.columns else []
    words = text if text in keep else "_text"
    joined = df.select(*keep, "_host", "_declared", *salt, *([] if text in keep else [F.col(text).alias("_text")])).join(host, on, "left")

    def judge(texts: pa.Array, declared: pa.Array, *levels: pa.Array) -> pa.Array:
        ll, size = likelihoods(_plain(texts) if html else texts, model)
        own = _softmax(ll) * (size > 0)[:, None]
        prior = np.broadcast_to(base, ll.shape)
        for level in levels:  # suffix, domain, host
            c = np.array([x or [0] * n for x in level.to_pylist()], np.float64).reshape(-1, n) / 1e6
            c = np.maximum(c - own, 0.0)
            prior = (c + SMOOTHING * prior) / (c.sum(1, keepdims=True) + SMOOTHING)
        post = _softmax(ll + np.log(prior) + told[[primary(d, langs) for d in declared.to_pylist()]])
        none = size == 0
        parts = [
            pa.array([langs[i] for i in post.argmax(1)], pa.string(), mask=none), pa.array(np.where(none, 0.0, post.max(1))),
            pa.array([langs[i] for i in own.argmax(1)], pa.string(), mask=none), pa.array([langs[i] for i in prior.argmax(1)], pa.string()),
        ]
        release()
        return pa.StructArray.from_arrays(parts, names=["lang", "confidence", "text_lang", "host_lang"])

    def judged(it: Iterator[tuple[pa.Array, ...]]) -> Iterator[pa.Array]:
        for texts, declared, suffix, domain, own_host in it:
            yield judge(texts, declared, suffix, domain, own_host)

    found = F.arrow_udf(judged, "lang string, confidence double, text_lang string, host_lang string")
    out = joined.select(*keep, found(words, "_declared", "c_suffix", "c_domain", "c_host").alias("_found"))
    return out.select(*keep, "_found.lang", "_found.confidence", "_found.text_lang", "_found.host_lang")


def markup_lang(html: str) -> Column:
    """The lang of the page's first <html> tag outside comments, wherever it stands; null for none."""
    tag = F.regexp_extract(F.regexp_replace(html, r"(?s)<!--.*?(?:-->|\z)", " "), r"(?i)<html\b[^>]*", 0)
    return F.nullif(F.regexp_extract(tag, r"(?i)\blang\s*=\s*[\"']?([A-Za-z0-9_-]+)", 1), F.lit(""))


def identify_pages(pages: DataFrame, model: Model) -> DataFrame:
    return identify(pages, model, F.col("url"), markup_lang("html"), text="html", html=True, keep=["page_id", "url"])


def accept(docs: DataFrame, model: Model, min_confidence: float = 0.5) -> DataFrame:
    """Rows whose language is settled, all columns unchanged; source stands for the host, lang for the declaration.

    Rejected: texts without a letter (null and empty ones too), texts that no fitted language explains (`und`), and
    texts whose best language is less likely than min_confidence.  Repeated rows are judged alike.  An empty table gives
    an empty result.  Columns named lang, confidence, text_lang and host_lang come through as they are.
    """
    own = [f"_{i}" for i in range(len(docs.columns))]
    named = dict(zip(docs.columns, own))
    judged = identify(docs.toDF(*own), model, F.col(named["source"]), F.col(named["lang"]), text=named["text"])
    kept = judged.where((F.col("lang") != OTHER) & (F.col("confidence") >= min_confidence))
    return kept.select([F.col(own[i]).alias(c) for i, c in enumerate(docs.columns)])
