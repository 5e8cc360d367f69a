"""Exact Jaccard self-join of word-n-gram sets by prefix trees, and the classes it links.

1. Texts with equal sets collapse to one representative, by the digests of their sets.
2. Document frequencies of the representatives' n-grams, counted exactly over 32-bit cells, give one global order: rare
   first.  A set whose probing prefix holds only n-grams of one document can have no partner and leaves here.
3. Representatives that share a prefix n-gram, which is in an indexing prefix of at least one, fall into one shard.
4. A shard is cut into parts of bounded n-grams.  Each part's ordered sets form a compressed trie; a set walks down it,
   adding each edge's overlap once for all sets below, and leaves a subtree when even the remaining lengths cannot reach
   the required overlap, or when its documents are linked to it already.
5. Only shards of several parts go on: first every part meets a few pivots (heads of the shard's largest classes so far),
   which closes a large group of near copies with one pass over it.  Sets that still share a prefix n-gram with a set of
   another class form new, smaller shards, in which only sets outside the largest class probe the others.
6. The links found (a spanning set per task) are closed into components.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tracekit.llm import common
from tracekit.llm.substring import _bucket_of, _first_of_runs, _member, _one, _slots, _two
from tracekit.llm.textscan import FOLDED, U64, Words, grams, pack, planes, release, row_slices, unpack, unplanes

N, PERCENT = 5, 75
#: N-grams in one part of a shard at most (a single larger set is a part of its own), the pivots that all parts meet, and
#: the pieces in which a shard's rows meet what is known of the shard.
PART_GRAMS, PIVOTS, SALTS = 1_000_000, 8, 32


def sets_of(column, n: int = N) -> list[np.ndarray]:
    """Ascending distinct n-gram hashes of every row; a text of 1 to n-1 words has its whole sequence as one."""
    out = []
    for first, rows in row_slices(column):
        w = Words(column.slice(first, rows), FOLDED)
        g = grams(w.hash, n, 0)
        for a, b in zip(w.ptr[:-1].tolist(), w.ptr[1:].tolist()):
            k = b - a
            if k >= n:
                s = np.sort(g[a : b - n + 1])
                out.append(s[_first_of_runs(s)])
            else:
                out.append(grams(w.hash[a:b], k, 0) ^ U64(k) if k else np.zeros(0, U64))
    return out


def _digest(s: np.ndarray) -> bytes:
    return hashlib.blake2b(s.tobytes(), digest_size=16).digest()


def _profile_fn(n: int):
    def f(batches):
        for batch in batches:
            ids, sizes, digests = batch.column(0), [], []
            for s in sets_of(batch.column(1), n):
                sizes.append(len(s))
                digests.append(_digest(s) if len(s) else None)
            yield pa.RecordBatch.from_arrays([batch.column(2), ids, pa.array(sizes, pa.int64()), pa.array(digests, pa.binary())], names=["pid", "doc_id", "n", "digest"])
        release()

    return f


def _chosen(table: pa.Table, reps: pa.Table, n: int):
    """(id, set) of the classes that this block represents."""
    want, out = dict(zip(reps["digest"].to_pylist(), reps["rep"].to_pylist())), []
    for s in sets_of(table["text"], n):
        if len(s) and (rep := want.pop(_digest(s), None)) is not None:
            out.append((rep, s))
    return out


def _frequency_fn(n: int, buckets: int):
    def f(left: pa.Table, right: pa.Table) -> pa.Table:
        sets = [s for _, s in _chosen(left, right, n)] if left.num_rows and right.num_rows else []
        keys = np.sort(np.concatenate(sets) >> U64(32)).astype(np.uint32) if sets else np.zeros(0, np.uint32)
        rows = [(b, pack(keys[s], 32)) for b, s in _slots(_bucket_of(keys.astype(U64) << U64(32), buckets))]
        return pa.table({"bucket": pa.array([b for b, _ in rows], pa.int32()), "pid": pa.array([left["pid"][0].as_py()] * len(rows) if rows else [], pa.int32()), "blob": pa.array([x for _, x in rows], pa.binary())})

    return f


def _frequent(table: pa.Table) -> pa.Table:
    """For each block, its cells with two documents or more, and their counts."""
    own = [unpack(x, 32) for x in table["blob"].to_pylist()]
    keys, counts = np.unique(np.concatenate(own), return_counts=True)
    keys, counts = keys[counts > 1], counts[counts > 1]
    blobs = []
    for x in own:
        x = x[_first_of_runs(x)]
        at = np.minimum(np.searchsorted(keys, x), max(len(keys) - 1, 0))
        hit = keys[at] == x if len(keys) else np.zeros(len(x), bool)
        blobs.append(pack(x[hit], 32) + planes(counts[at[hit]].astype(np.uint32)) if hit.any() else None)
    return pa.table({"pid": table["pid"], "blob": pa.array(blobs, pa.binary())}).filter(pa.array([b is not None for b in blobs]))


def _record_fn(n: int, percent: int):
    def f(left: pa.Table, right: pa.Table) -> pa.Table:
        rows = []
        if left.num_rows and right.num_rows:
            ids = right.filter(right["blob"].is_null())
            blobs = [b for b in right["blob"].to_pylist() if b]
            if blobs:
                cell = np.concatenate([unpack(b[: len(b) // 2], 32) for b in blobs]).astype(U64)
                count = np.concatenate([unplanes(b[len(b) // 2 :], np.uint32) for b in blobs])
                o = np.argsort(cell)
                cell, count = cell[o] << U64(32), count[o]
                chosen = _chosen(left, ids, n)
                ends = np.cumsum([len(s) for _, s in chosen]).tolist()
                at, found = _member(np.concatenate([s for _, s in chosen] or [np.zeros(0, U64)]) & U64(0xFFFFFFFF00000000), cell)
                for (d, s), end in zip(chosen, ends):
                    k = len(s)
                    many = found[end - k : end]
                    alone = k - int(many.sum())
                    probe = k - -(-percent * k // 100) + 1 - alone
                    if probe > 0:
                        t, c = s[many], count[at[end - k : end][many]]
                        t = t[np.lexsort((t, c))]
                        index = k - -(-2 * percent * k // (100 + percent)) + 1 - alone
                        rows.append((d, k, probe, max(index, 0), planes(t)))
        cols = list(zip(*rows)) if rows else [[]] * 5
        return pa.table({"rep": pa.array(cols[0], pa.int64()), "n": pa.array(cols[1], pa.int64()), "probe": pa.array(cols[2], pa.int32()), "idx": pa.array(cols[3], pa.int32()), "grams": pa.array(cols[4], pa.binary())})

    return f


_RECORD = "rep long, n long, probe int, idx int, grams binary"


def _prefix_fn(buckets: int):
    """Per bucket the probing prefixes' n-grams with their representatives, whether indexed, and their classes so far."""

    def f(batches):
        for batch in batches:
            keys, reps, index, classes = [], [], [], []
            for r, p, i, g, c in zip(*(batch.column(c).to_pylist() for c in ("rep", "probe", "idx", "grams", "cls"))):
                t = unplanes(g, U64)[:p]
                keys.append(t)
                reps.append(np.full(len(t), r, np.int64))
                classes.append(np.full(len(t), c, np.int64))
                index.append(np.arange(len(t)) < i)
            if not keys:
                continue
            keys, reps, index, classes = np.concatenate(keys), np.concatenate(reps), np.concatenate(index).astype(np.uint8), np.concatenate(classes)
            o = np.argsort(keys, kind="stable")
            keys, reps, index, classes = keys[o], reps[o], index[o], classes[o]
            rows = [(b, planes(keys[s]), planes(reps[s]), planes(index[s]), planes(classes[s])) for b, s in _slots(_bucket_of(keys, buckets))]
            cols = list(zip(*rows)) if rows else [[]] * 5
            yield pa.RecordBatch.from_arrays([pa.array(cols[0], pa.int32()), *(pa.array(c, pa.binary()) for c in cols[1:])], names=["bucket", "keys", "reps", "idx", "cls"])
        release()

    return f


class Forest:
    """Union-find whose roots are the smallest members."""

    def __init__(self):
        self.up: dict[int, int] = {}

    def find(self, x):
        up = self.up
        root = x
        while (y := up.get(root, root)) != root:
            root = y
        while x != root:
            up[x], x = root, up.get(x, x)
        return root

    def join(self, x, y):
        x, y = self.find(x), self.find(y)
        if x != y:
            self.up[max(x, y)] = min(x, y)

    def edges(self) -> pa.Table:
        rows = [(x, self.find(x)) for x in self.up]
        return pa.table({"a": pa.array([x for x, _ in rows], pa.int64()), "b": pa.array([y for _, y in rows], pa.int64())})


def _shard_edges(table: pa.Table) -> pa.Table:
    """Chains of representatives that share a live prefix n-gram, as a forest.  Live: some set has it in its indexing
    prefix, and not all sets that have it are of one class.
    """
    keys, reps, idx, cls = (np.concatenate([unplanes(x, t) for x in table[c].to_pylist()]) for c, t in (("keys", U64), ("reps", np.int64), ("idx", np.uint8), ("cls", np.int64)))
    o = np.lexsort((reps, keys))
    keys, reps, idx, cls = keys[o], reps[o], idx[o], cls[o]
    at = np.flatnonzero(_first_of_runs(keys))
    runs = np.diff(np.r_[at, len(keys)])
    live = np.repeat((np.maximum.reduceat(idx, at) > 0) & (np.minimum.reduceat(cls, at) != np.maximum.reduceat(cls, at)), runs)
    pair = np.flatnonzero((keys[1:] == keys[:-1]) & live[1:])
    forest = Forest()
    if len(pair):
        both = np.unique(np.stack([reps[pair], reps[pair + 1]], 1), axis=0)
        for x, y in both.tolist():
            forest.join(x, y)
    return forest.edges()


class Trie:
    """Compressed prefix tree over token sequences in ascending order, which lie end to end in one array; each node
    covers a run of them, and its children are made when it is first visited.
    """

    def __init__(self, flat: np.ndarray, at: np.ndarray, sizes: np.ndarray):
        self.flat, self.at, self.sizes = flat, at, sizes
        self.root = self._node(0, len(sizes), 0)

    def _node(self, lo: int, hi: int, depth: int):
        """[edge from, edge to, lo, hi, least size, most remaining, children, sequences that end here, depth]"""
        flat, at = self.flat, self.at
        a, b = at[lo] + depth, at[hi - 1] + depth
        most = min(at[lo + 1] - a, at[hi] - b)
        differ = np.flatnonzero(flat[a : a + most] != flat[b : b + most])
        step = int(differ[0]) if len(differ) else int(most)
        end = depth + step
        rest = int((at[lo + 1 : hi + 1] - at[lo:hi]).max()) - end
        return [a, a + step, lo, hi, int(self.sizes[lo:hi].min()), rest, None, None, end]

    def children(self, node):
        if node[6] is None:
            lo, hi, depth = node[2], node[3], node[8]
            done = lo + int((self.at[lo + 1 : hi + 1] - self.at[lo:hi] == depth).sum())  # shorter ones stand first
            first = self.flat[self.at[done:hi] + depth]
            cuts = np.r_[np.flatnonzero(_first_of_runs(first)), len(first)] + done if len(first) else []
            node[7] = (lo, done)
            node[6] = [self._node(int(x), int(y), depth) for x, y in zip(cuts[:-1], cuts[1:])]
        return node[6]

    def linked(self, mark: np.ndarray, length: int, size: int, percent: int, classes: np.ndarray, own, below: int):
        """Sequences under `below`, not of the class that own() gives at the time, whose Jaccard with the marked set
        reaches percent.
        """
        stack = [(self.root, 0)]
        while stack:
            node, have = stack.pop()
            lo, hi = node[2], min(node[3], below)
            if lo >= hi:
                continue
            have += int(np.count_nonzero(mark[self.flat[node[0] : node[1]]]))
            if (100 + percent) * (have + min(node[5], length - have)) < percent * (size + node[4]):
                continue
            if (classes[lo:hi] == own()).all():
                continue
            kids = self.children(node)
            for i in range(node[7][0], min(node[7][1], hi)):
                if classes[i] != own() and (100 + percent) * have >= percent * (size + int(self.sizes[i])):
                    yield i
            stack.extend((kid, have) for kid in kids)


def join_local(ids: np.ndarray, sizes: np.ndarray, classes: np.ndarray, sets: list[np.ndarray], probes: np.ndarray, index: np.ndarray, percent: int) -> list[tuple[int, int]]:
    """Links (id, id) that join the classes of probing and indexed sets wherever their Jaccard reaches percent.

    classes are those known before; sets of one class are never compared.  Where all sets are probes and indexed, each
    pair is looked at once.
    """
    if not len(ids):
        return []
    at = np.r_[0, np.cumsum([len(s) for s in sets])]
    tokens = np.unique(np.concatenate(sets), return_inverse=True)[1].astype(np.uint32)
    order = np.array(sorted(range(len(ids)), key=lambda i: tokens[at[i] : at[i + 1]].byteswap().tobytes()), np.int64)
    tree = order[index[order]]
    if not len(tree):
        return []
    place = {int(i): k for k, i in enumerate(tree)}
    flat = np.concatenate([tokens[at[i] : at[i + 1]] for i in tree])
    trie = Trie(flat, np.r_[0, np.cumsum([len(sets[i]) for i in tree])], sizes[tree])
    known, label = np.unique(classes, return_inverse=True)
    members = {k: np.flatnonzero(label == k) for k in range(len(known))} if len(known) < len(ids) else {k: np.array([i]) for k, i in enumerate(np.argsort(label))}
    held, both = label[tree], bool(probes.all() and index.all())
    position = np.full(len(ids), -1, np.int64)
    position[tree] = np.arange(len(tree))
    mark, links = np.zeros(int(tokens.max()) + 1, bool), []
    for i in order[probes[order]]:
        own = tokens[at[i] : at[i + 1]]
        mark[own] = True
        for j in trie.linked(mark, len(own), int(sizes[i]), percent, held, lambda i=i: label[i], place[int(i)] if both else len(tree)):
            x, y = int(label[i]), int(held[j])
            if x == y:
                continue
            links.append((int(ids[i]), int(ids[tree[j]])))
            if len(members[x]) < len(members[y]):
                x, y = y, x
            moved = members.pop(y)
            label[moved] = x
            spots = position[moved]
            held[spots[spots >= 0]] = x
            members[x] = np.r_[members[x], moved]
        mark[own] = False
    return links


def _join_fn(percent: int):
    def f(table: pa.Table) -> pa.Table:
        ids, sizes, classes = (np.asarray(table[c]).astype(np.int64) for c in ("rep", "n", "cls"))
        sets = [unplanes(g, U64) for g in table["grams"].to_pylist()]
        probes, indexed = (np.asarray(table[c]).astype(bool) for c in ("probes", "indexed"))
        links = join_local(ids, sizes, classes, sets, probes, indexed, percent)
        if probes.all() and indexed.all():  # one link to the least member instead
            forest = Forest()
            for x, y in links:
                forest.join(x, y)
            return forest.edges()
        return pa.table({"a": pa.array([x for x, _ in links], pa.int64()), "b": pa.array([y for _, y in links], pa.int64())})

    return f


def _joined(tasks: DataFrame, percent: int, *keys: str) -> DataFrame:
    """tasks: keys, rep, n, cls, grams, probes, indexed."""
    return tasks.groupBy(*keys).applyInArrow(_one(_join_fn(percent)), "a long, b long")


def _told(rows: DataFrame, facts: DataFrame) -> DataFrame:
    """rows with the columns of facts (one row a component, null for none); a component may hold most rows."""
    salted = facts.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    return rows.withColumn("_salt", F.pmod(F.xxhash64("rep", F.lit(2)), F.lit(SALTS)).cast("int")).join(salted, ["component", "_salt"], "left").drop("_salt")


def _dealt(records: DataFrame, shards: DataFrame, part_grams: int) -> DataFrame:
    """records with component, parts and part: each shard's sets dealt into parts of about part_grams n-grams."""
    rows = records.join(shards, "rep")
    sized = rows.groupBy("component").agg(F.ceil(F.sum(F.length("grams") / 8) / F.lit(part_grams)).cast("int").alias("parts"))
    rows = _told(rows, sized.where("parts > 1")).withColumn("parts", F.coalesce("parts", F.lit(1)))
    return rows.withColumn("part", F.pmod(F.xxhash64("rep"), F.col("parts")).cast("int"))


def _chains(records: DataFrame, buckets: int) -> DataFrame:
    """(rep, component): shards of sets that share a live prefix n-gram."""
    prefixes = records.mapInArrow(_prefix_fn(buckets), "bucket int, keys binary, reps binary, idx binary, cls binary")
    return common.cut(common.components(prefixes.groupBy("bucket").applyInArrow(_one(_shard_edges), "a long, b long")).withColumnRenamed("node", "rep"))


def _links(records: DataFrame, buckets: int, percent: int, part_grams: int) -> DataFrame:
    """(a, b): links whose closure joins all records with Jaccard of percent or more."""
    fields, task = ["rep", "n", "probe", "idx", "grams", "cls"], ["component", "part", "rep", "n", "cls", "grams"]
    flags = lambda p, i: [F.lit(p).alias("probes"), F.lit(i).alias("indexed")]
    placed = common.cut(_dealt(records, _chains(records, buckets), part_grams))
    links = common.cut(_joined(placed.select(*task, *flags(True, True)), percent, "component", "part"))
    wide = placed.where("parts > 1")
    if wide.isEmpty():
        return links
    # pivots: heads of a shard's largest classes meet all of its parts; the links so far are stars within a part
    wide = common.cut(wide.drop("cls").join(links.toDF("rep", "head"), "rep", "left").withColumn("cls", F.coalesce("head", "rep")).drop("head"))
    ranked = wide.groupBy("component", "cls").agg(F.count(F.lit(1)).alias("size"))
    ranked = ranked.withColumn("rank", F.row_number().over(Window.partitionBy("component").orderBy(F.desc("size"), "cls"))).where(F.col("rank") <= PIVOTS)
    heads = wide.join(ranked.select(F.col("cls").alias("rep")), "rep", "left_semi")
    sent = heads.withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    met = common.cut(_joined(sent.select(*task, *flags(True, False)).union(wide.select(*task, *flags(False, True))), percent, "component", "part"))
    # what still shares a prefix n-gram with another class
    labels = wide.select("rep", "cls")
    known = common.components(met.join(labels.toDF("a", "ca"), "a").join(labels.toDF("b", "cb"), "b").select(F.col("ca").alias("a"), F.col("cb").alias("b")))
    wide = common.cut(wide.join(known.toDF("cls", "head"), "cls", "left").withColumn("cls", F.coalesce("head", "cls")).select(fields))
    rest = common.cut(_dealt(wide, _chains(wide, buckets), part_grams))
    links = links.union(met).union(_joined(rest.where("parts = 1").select(*task, *flags(True, True)), percent, "component", "part"))
    large = rest.where("parts > 1")
    if large.isEmpty():
        return links
    # shards of several parts again: sets outside the largest class, in groups, meet every part
    most = large.groupBy("component", "cls").agg(F.count(F.lit(1)).alias("size")).groupBy("component").agg(F.max(F.struct("size", "cls"))["cls"].alias("largest"))
    large = _told(large, most).withColumn("minor", F.col("cls") != F.col("largest"))
    groups = large.where("minor").groupBy("component").agg(F.greatest(F.ceil(F.sum(F.length("grams") / 8) / F.lit(part_grams)).cast("int"), F.lit(1)).alias("groups"))
    large = common.cut(_told(large, groups))
    probes = large.where("minor").withColumn("i", F.pmod(F.xxhash64("rep", F.lit(1)), F.col("groups")).cast("int")).withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    indexed = large.where("groups is not null").withColumn("i", F.explode(F.sequence(F.lit(0), F.col("groups") - 1)))
    last = probes.select("i", *task, *flags(True, False)).union(indexed.select("i", *task, *flags(False, True)))
    return links.union(_joined(last, percent, "component", "i", "part"))


def classes(docs: DataFrame, n: int = N, percent: int = PERCENT, n_blocks: int | None = None, part_grams: int = PART_GRAMS) -> DataFrame:
    """(doc_id, n_shingles, component_id), one row per input row.

    Two rows link when 100 * |intersection| >= percent * |union| of their sets of distinct n-word shingles (A-Z
    lowered).  component_id is the smallest doc_id reachable by links, itself included.  Rows without words (null,
    empty, blank) have an empty set and link with nothing.  Rows with equal sets link; rows that repeat a doc_id
    belong together; a row with a null id reports the class its text belongs to (null if it has no partner with an id).
    Only doc_id and text are read, so other columns cannot clash.  An empty table gives an empty result.
    """
    blocks = n_blocks or common.block_count(docs)
    buckets = n_blocks or common.shard_count(docs)
    dealt = common.blocks(docs, blocks)
    by_pid = dealt.groupBy("pid")
    rows = common.cut(dealt.select("doc_id", "text", "pid").mapInArrow(_profile_fn(n), "pid int, doc_id long, n long, digest binary"))
    held = rows.where("digest is not null").groupBy("pid", "digest").agg(F.min("doc_id").alias("first"))
    rep = held.groupBy("digest").agg(F.min("first").alias("rep"))
    held = common.cut(held.join(rep, "digest").where("rep is not null"))
    reps = held.where("first = rep").select("pid", "rep", "digest")
    counts = by_pid.cogroup(reps.groupBy("pid")).applyInArrow(_two(_frequency_fn(n, buckets)), "bucket int, pid int, blob binary")
    shared = counts.groupBy("bucket").applyInArrow(_one(_frequent), "pid int, blob binary")
    known = reps.select("pid", "rep", "digest", F.lit(None).cast("binary").alias("blob")).union(shared.select("pid", F.lit(None).cast("long"), F.lit(None).cast("binary"), "blob"))
    records = common.cut(by_pid.cogroup(known.groupBy("pid")).applyInArrow(_two(_record_fn(n, percent)), _RECORD).withColumn("cls", F.col("rep")))
    links = _links(records, buckets, percent, part_grams)
    # representatives that stand for one id twice (rows repeating an id with other texts) belong together as well
    same = rows.where("digest is not null").join(held, ["pid", "digest"]).where("doc_id <> rep").select(F.col("doc_id").alias("a"), F.col("rep").alias("b"))
    repeats = rows.where("doc_id is not null and digest is not null").groupBy("doc_id").agg(F.count(F.lit(1)).alias("c")).where("c > 1").select("doc_id")
    same = same.join(repeats, F.col("a") == F.col("doc_id"), "left_semi")
    merged = common.components(links.union(same)).withColumnRenamed("node", "rep")
    found = held.join(merged, "rep", "left").select("pid", "digest", F.coalesce("component", "rep").alias("cls"))
    return rows.join(found, ["pid", "digest"], "left").select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("cls", "doc_id").alias("component_id"))


def _keep_fn():
    def f(left: pa.Table, right: pa.Table) -> pa.Table:
        heads, best = set(right["doc_id"].to_pylist()), {}
        ids = left["doc_id"].to_pylist()
        keep = [i is None for i in ids]
        for row, i in enumerate(ids):
            if i is not None and i in heads:
                best.setdefault(i, []).append(row)
        for rows in best.values():
            if len(rows) > 1:
                rows = sorted(rows, key=lambda r: (left["text"][r].as_py() or "", repr(left["rest"][r].as_py())))
            keep[rows[0]] = True
        return left.select(["text", "rest"]).filter(pa.array(keep, pa.bool_()))

    return f


def keep_one(docs: DataFrame, n: int = N, percent: int = PERCENT, n_blocks: int | None = None) -> DataFrame:
    """The input rows whose doc_id is their class's smallest, once each, all columns unchanged.

    Of rows that repeat an id the one of least text (then of least other columns) stays; rows with a null id stay all.
    Rows without words are classes of their own.  Texts move once, into blocks by id, and are neither sorted nor
    aggregated.  An empty table gives an empty result; columns may have any name.
    """
    blocks = n_blocks or common.block_count(docs)
    heads = classes(docs, n, percent, n_blocks).where("doc_id = component_id").select("doc_id").distinct()
    rest = F.struct(*[F.col(f"`{c}`") for c in docs.columns if c != "text"]).alias("rest")
    dealt = common.blocks(docs, blocks, extra=[rest])
    sides = dealt.groupBy("pid").cogroup(heads.select(common.block_of("doc_id", blocks).alias("pid"), "doc_id").groupBy("pid"))
    out = sides.applyInArrow(_two(_keep_fn()), f"text string, rest {dealt.schema['rest'].dataType.simpleString()}")
    return out.select([F.col("text") if c == "text" else F.col("rest")[c].alias(c) for c in docs.columns])
