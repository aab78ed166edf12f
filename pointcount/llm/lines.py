"""Reversible line dedup with sharded cuckoo filters over exact reference counts (operator 7).

The exact state is a reference table of (line key, document). Inserting documents adds references, deleting documents
removes theirs, and counts follow, so every decision can be taken back. The keys that are common enough to be dropped
also stand in cuckoo filters, one for each shard of the key space, with insertion and deletion of fingerprints;
a line is first tested there, and only what the filter lets through is looked up in the exact table. False positives
of a filter therefore cost a look-up, never a line.

``begin`` writes this state (references, counts of every key, filters of the common ones) and ``revise`` takes a batch of
insertions and deletions: it counts the touched keys anew, writes the references of touched shards only, and inserts and
deletes fingerprints in the filters of the shards where a key rose to the threshold or fell below it. A state dedups any
documents (``dedup_lines(docs, state=...)``) as a rebuilt one would.

Keys are 128-bit hashes of the stripped, lower-cased line. Counts come from a map-side combined aggregation, so a line
that a third of all documents hold does not gather in one task. The table of common keys goes to every task while it
is under ``broadcast_bytes``; beyond that references are joined with it and documents with their dropped keys.

Defined results: null or empty text: one empty line, kept; null doc_id: the row passes unchanged and counts for no
line; rows that repeat a doc_id are one document for the counts and each row loses the same lines; a line that
occurs several times in a document counts once and all its lines share one fate.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import id_text, mix64, per_batch, saved, tidy, utf8

BLANK = b" \t\n\v\f\r"
LEAST_CHARS, LEAST_DOCS = 20, 3
KEYS_A_SHARD = 1 << 15
STATE_SHARDS = 64
BROADCAST_BYTES = 32 << 20


class CuckooFilter:
    """Four 16-bit fingerprints a bucket, partial-key cuckoo hashing; ``full`` keys overflow into a list."""

    slots = 4

    def __init__(self, capacity: int, table: np.ndarray | None = None, spare: list[tuple[int, int]] | None = None) -> None:
        buckets = 1 << max(2, int(np.ceil(np.log2(max(1, capacity) / (self.slots * 0.85)))))
        self.table = np.zeros((buckets, self.slots), np.uint16) if table is None else table
        self.mask, self.spare = len(self.table) - 1, spare or []

    @staticmethod
    def prints(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        h = mix64(keys.astype(np.uint64))
        return (h >> np.uint64(48)).astype(np.uint16) | np.uint16(1), h.astype(np.int64) & 0x7FFFFFFF

    def other(self, place: int, mark: int) -> int:
        return (place ^ (mark * 0x5BD1E995)) & self.mask

    def insert(self, key: int) -> None:
        marks, places = self.prints(np.array([key], np.uint64))
        mark, place = int(marks[0]), int(places[0]) & self.mask
        for p in (place, self.other(place, mark)):
            free = np.flatnonzero(self.table[p] == 0)
            if len(free):
                self.table[p, free[0]] = mark
                return
        for turn in range(500):
            slot = (mark + turn) % self.slots
            mark, self.table[place, slot] = int(self.table[place, slot]), mark
            place = self.other(place, mark)
            free = np.flatnonzero(self.table[place] == 0)
            if len(free):
                self.table[place, free[0]] = mark
                return
        self.spare.append((place, mark))

    def delete(self, key: int) -> bool:
        marks, places = self.prints(np.array([key], np.uint64))
        mark, place = int(marks[0]), int(places[0]) & self.mask
        for p in (place, self.other(place, mark)):
            found = np.flatnonzero(self.table[p] == mark)
            if len(found):
                self.table[p, found[0]] = 0
                return True
            if (p, mark) in self.spare:
                self.spare.remove((p, mark))
                return True
        return False

    def contains(self, keys: np.ndarray) -> np.ndarray:
        marks, places = self.prints(keys)
        first = places & self.mask
        second = (first ^ (marks.astype(np.int64) * 0x5BD1E995)) & self.mask
        found = (self.table[first] == marks[:, None]).any(1) | (self.table[second] == marks[:, None]).any(1)
        for p, m in self.spare:
            found |= (marks == m) & ((first == p) | (second == p))
        return found

    def to_bytes(self) -> bytes:
        tail = np.array(self.spare, np.int64).ravel()
        return np.int64(len(self.table)).tobytes() + self.table.tobytes() + tail.tobytes()

    @classmethod
    def from_bytes(cls, data: bytes) -> CuckooFilter:
        n = int(np.frombuffer(data, np.int64, 1)[0])
        table = np.frombuffer(data, np.uint16, n * cls.slots, 8).reshape(n, cls.slots).copy()
        tail = np.frombuffer(data, np.int64, -1, 8 + table.nbytes).reshape(-1, 2)
        return cls(0, table, [(int(p), int(m)) for p, m in tail])


def line_key(line: bytes, least_chars: int) -> tuple[int, int] | None:
    """128-bit hash of a line's key as two signed longs, or None if the key is too short."""
    import xxhash

    key = line.strip(BLANK).lower()
    if len(key) < least_chars or not key.isascii() and len(key.decode("utf-8", "replace")) < least_chars:
        return None
    h = xxhash.xxh3_128_digest(key)
    return int.from_bytes(h[:8], "little", signed=True), int.from_bytes(h[8:], "little", signed=True)


def references(docs: DataFrame, least_chars: int = LEAST_CHARS) -> DataFrame:
    """The exact reference table: one row for each line key and document that holds it."""

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        k1, k2, ids = [], [], []
        for doc_id, text in zip(batch.column("doc_id").to_pylist(), utf8(batch)):
            for a, b in {k for line in text.split(b"\n") if (k := line_key(line, least_chars))}:
                k1.append(a)
                k2.append(b)
                ids.append(doc_id)
        return pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in (k1, k2, ids)], ["k1", "k2", "doc_id"])

    rows = id_text(docs).where("doc_id is not null and text is not null")
    return per_batch(rows, run, "k1 long, k2 long, doc_id long").dropDuplicates(["k1", "k2", "doc_id"])


def common_keys(refs: DataFrame, least_docs: int = LEAST_DOCS) -> DataFrame:
    """Keys held by enough documents, with their count and the document that keeps its lines."""
    counts = refs.groupBy("k1", "k2").agg(F.count(F.lit(1)).alias("n_docs"), F.max("doc_id").alias("keeper"))
    return counts.where(F.col("n_docs") >= least_docs)


def filters(common: DataFrame, shards: int) -> DataFrame:
    """A cuckoo filter for each shard, built where the shard's keys lie."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys: dict[int, list[int]] = {}
        for batch in batches:
            for shard, k in zip(batch.column("shard").to_pylist(), batch.column("k1").to_pylist()):
                keys.setdefault(shard, []).append(k & (1 << 64) - 1)
        out = []
        for shard, own in keys.items():
            f = CuckooFilter(len(own))
            for k in own:
                f.insert(k)
            out.append((shard, f.to_bytes()))
        yield pa.RecordBatch.from_arrays([pa.array([o[0] for o in out], pa.int32()), pa.array([o[1] for o in out], pa.binary())], ["shard", "filter"])

    rows = common.select(F.pmod("k1", F.lit(shards)).cast("int").alias("shard"), "k1").repartition(shards, "shard")
    return rows.mapInArrow(run, "shard int, filter binary")


@dataclass(frozen=True)
class LineState:
    """Stored state of incremental dedup: (shard, k1, k2, doc_id), (shard, k1, k2, n_docs, keeper) of all keys, and
    (shard, filter) of the keys held by ``least_docs`` documents or more."""

    refs: DataFrame
    counts: DataFrame
    filters: DataFrame
    least_docs: int = LEAST_DOCS
    least_chars: int = LEAST_CHARS
    shards: int = STATE_SHARDS

    @property
    def common(self) -> DataFrame:
        return self.counts.where(F.col("n_docs") >= self.least_docs).select("k1", "k2", "n_docs", "keeper")


def in_shards(rows: DataFrame, shards: int) -> DataFrame:
    return rows.withColumn("shard", F.pmod("k1", F.lit(shards)).cast("int"))


def counted(refs: DataFrame) -> DataFrame:
    return refs.groupBy("shard", "k1", "k2").agg(F.count(F.lit(1)).alias("n_docs"), F.max("doc_id").alias("keeper"))


def begin(docs: DataFrame, least_chars: int = LEAST_CHARS, least_docs: int = LEAST_DOCS, shards: int = STATE_SHARDS) -> LineState:
    """State of a first set of documents."""
    refs = saved(in_shards(references(docs, least_chars), shards), "line-refs")
    counts = saved(counted(refs), "line-counts")
    built = saved(filters(counts.where(F.col("n_docs") >= least_docs), shards), "line-filters")
    return LineState(refs, counts, built, least_docs, least_chars, shards)


def revise(state: LineState, inserted: DataFrame | None = None, deleted: DataFrame | None = None) -> LineState:
    """The state after documents (doc_id, text) came and documents (doc_id) went; an id in both is replaced."""
    refs, key = state.refs, ["shard", "k1", "k2"]
    gone = new = None
    if deleted is not None:
        gone = saved(refs.join(deleted.select(F.col("doc_id").cast("long").alias("doc_id")).distinct(), "doc_id", "left_semi").select(*key, "doc_id"), "refs-gone")
    if inserted is not None:
        new = saved(in_shards(references(inserted, state.least_chars), state.shards).select(*key, "doc_id"), "refs-new")
    moved = [x.select(*key) for x in (gone, new) if x is not None]
    if not moved:
        return state
    touched = saved(reduce(DataFrame.unionByName, moved).distinct(), "keys-touched")
    shards = [r["shard"] for r in touched.select("shard").distinct().collect()]  # ``state.shards`` at most
    there, rest = refs.where(F.col("shard").isin(shards)), refs.where(~F.col("shard").isin(shards))
    if gone is not None:
        there = there.join(gone, [*key, "doc_id"], "left_anti")
    if new is not None:
        there = there.unionByName(new).dropDuplicates([*key, "doc_id"])
    there = saved(there.select("shard", "k1", "k2", "doc_id"), "line-refs")
    after = saved(counted(there.join(touched, key, "left_semi")), "counts-touched")
    before = state.counts.join(touched, key, "left_semi")
    counts = saved(state.counts.join(touched, key, "left_anti").unionByName(after), "line-counts")
    both = before.select(*key, F.col("n_docs").alias("b")).join(after.select(*key, F.col("n_docs").alias("a")), key, "full")
    many = lambda c: F.coalesce(F.col(c), F.lit(0)) >= state.least_docs
    moves = both.where(many("a") != many("b")).select("shard", "k1", many("a").alias("risen"))
    return LineState(rest.select("shard", "k1", "k2", "doc_id").unionByName(there), counts, saved(revised(state.filters, moves), "line-filters"), state.least_docs, state.least_chars, state.shards)


def revised(filters: DataFrame, moves: DataFrame) -> DataFrame:
    """Filters after their shards' moves (shard, k1, risen). A shard's moves go to its filter's task a batch at a time."""
    none = F.lit(None)
    rows = filters.select("shard", "filter", none.cast("long").alias("k1"), none.cast("boolean").alias("risen")).unionByName(moves.select("shard", none.cast("binary").alias("filter"), "k1", "risen"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: tuple[int, CuckooFilter] | None = None
        for batch in batches:
            for shard, data, k1, risen in zip(*(batch.column(c).to_pylist() for c in ("shard", "filter", "k1", "risen"))):
                if held is None or held[0] != shard:
                    if held is not None:
                        yield one(*held)
                    held = (shard, CuckooFilter(KEYS_A_SHARD) if data is None else CuckooFilter.from_bytes(data))
                if k1 is not None:
                    (held[1].insert if risen else held[1].delete)(k1 & (1 << 64) - 1)
        if held is not None:
            yield one(*held)

    def one(shard: int, f: CuckooFilter) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array([shard], pa.int32()), pa.array([f.to_bytes()], pa.binary())], ["shard", "filter"])

    return rows.repartition("shard").sortWithinPartitions("shard", F.col("filter").isNull(), "risen", "k1").mapInArrow(tidy(run), "shard int, filter binary")


class CommonLines:
    """Filters before a sorted exact table; what tasks get when the table is small."""

    def __init__(self, k1: np.ndarray, k2: np.ndarray, keeper: np.ndarray, shards: dict[int, bytes], n: int) -> None:
        order = np.lexsort((k2, k1))
        self.k1, self.k2, self.keeper, self.data, self.n = k1[order], k2[order], keeper[order], shards, n
        self.shards: dict[int, CuckooFilter] = {}

    def maybe(self, k1: np.ndarray) -> np.ndarray:
        if not self.shards:
            self.shards = {s: CuckooFilter.from_bytes(d) for s, d in self.data.items()}
        shard, out = k1 % self.n, np.zeros(len(k1), bool)
        for s in np.unique(shard).tolist():
            at = shard == s
            if s in self.shards:
                out[at] = self.shards[s].contains(k1[at].astype(np.uint64))
        return out

    def keeper_of(self, a: int, b: int) -> int | None:
        i = int(np.searchsorted(self.k1, a))
        while i < len(self.k1) and self.k1[i] == a:
            if self.k2[i] == b:
                return int(self.keeper[i])
            i += 1
        return None


RESULT = "doc_id long, n_lines long, n_dropped long, kept_text string"


def _without(text: bytes, drop: set[tuple[int, int]], least_chars: int) -> tuple[int, int, bytes]:
    lines = text.split(b"\n")
    kept = [x for x in lines if line_key(x, least_chars) not in drop] if drop else lines
    return len(lines), len(lines) - len(kept), b"\n".join(kept) if drop else text


def dedup_lines(docs: DataFrame, least_chars: int = LEAST_CHARS, least_docs: int = LEAST_DOCS, broadcast_bytes: int = BROADCAST_BYTES, refs: DataFrame | None = None, other: tuple[str, ...] = (), state: LineState | None = None) -> DataFrame:
    """doc_id, n_lines, n_dropped, kept_text (and columns ``other``) of every row of ``docs``."""
    spark = docs.sparkSession
    if state is not None:
        refs, common, least_chars, shards = references(docs, state.least_chars), state.common, state.least_chars, state.shards
        n = common.count()
    else:
        refs = saved(references(docs, least_chars), "line-refs") if refs is None else refs
        common = saved(common_keys(refs, least_docs), "line-common")
        n = common.count()
        shards = max(1, -(-n // KEYS_A_SHARD))
    keep = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), *(F.col(f"`{c}`") for c in other))
    fields = [f for f in keep.schema.fields if f.name in other]
    schema = ", ".join([RESULT, *(f"`{f.name}` {f.dataType.simpleString()}" for f in fields)])

    def result(batch: pa.RecordBatch, rows: list[tuple[int, int, bytes]]) -> pa.RecordBatch:
        columns = [batch.column("doc_id"), pa.array([r[0] for r in rows], pa.int64()), pa.array([r[1] for r in rows], pa.int64()), pa.array([r[2] for r in rows], pa.binary()).cast(pa.string(), safe=False)]
        return pa.RecordBatch.from_arrays(columns + [batch.column(c) for c in other], ["doc_id", "n_lines", "n_dropped", "kept_text", *other])

    built = filters(common, shards) if state is None else state.filters
    if 32 * n <= broadcast_bytes:
        table = common.select("k1", "k2", "keeper").toArrow()  # n rows, checked above
        lookup = CommonLines(*(table.column(c).to_numpy() for c in ("k1", "k2", "keeper")), {r["shard"]: bytes(r["filter"]) for r in built.collect()}, shards)
        sent = spark.sparkContext.broadcast(lookup)

        def run(batch: pa.RecordBatch) -> pa.RecordBatch:
            look, texts, ids = sent.value, utf8(batch), batch.column("doc_id").to_pylist()
            where, keys = [], []
            for row, (doc_id, text) in enumerate(zip(ids, texts)):
                if doc_id is not None:
                    for line in text.split(b"\n"):
                        if k := line_key(line, least_chars):
                            where.append(row)
                            keys.append(k)
            drops: dict[int, set] = {}
            if keys:
                for i in np.flatnonzero(look.maybe(np.array([k[0] for k in keys], np.int64))).tolist():
                    keeper = look.keeper_of(*keys[i])
                    if keeper is not None and ids[where[i]] != keeper:
                        drops.setdefault(where[i], set()).add(keys[i])
            return result(batch, [_without(t, drops.get(row, set()), least_chars) for row, t in enumerate(texts)])

        return per_batch(keep, run, schema)

    def pass_filter(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: tuple[int, CuckooFilter] | None = None
        for batch in batches:  # sorted by shard, each shard's filter before its references
            shard, data, k1 = batch.column("shard").to_pylist(), batch.column("filter").to_pylist(), batch.column("k1").to_numpy(zero_copy_only=False)
            keep_rows = np.zeros(len(shard), bool)
            edges = [0, *[i for i in range(1, len(shard)) if shard[i] != shard[i - 1] or data[i] is not None], len(shard)]
            for a, b in zip(edges, edges[1:]):
                if data[a] is not None:
                    held, a = (shard[a], CuckooFilter.from_bytes(data[a])), a + 1
                if a < b and held and held[0] == shard[a]:
                    keep_rows[a:b] = held[1].contains(k1[a:b].astype(np.int64).astype(np.uint64))
            yield batch.filter(pa.array(keep_rows)).select(["k1", "k2", "doc_id"])

    empty = F.lit(None)
    split = 16  # a shard's references may go to as many tasks, each with a copy of the filter
    marked = refs.select(F.pmod("k1", F.lit(shards)).cast("int").alias("shard"), F.pmod(F.xxhash64("doc_id"), F.lit(split)).cast("int").alias("part"), empty.cast("binary").alias("filter"), F.coalesce("k1", F.lit(0)).alias("k1"), "k2", "doc_id")
    tests = built.select("shard", F.explode(F.array(*map(F.lit, range(split)))).alias("part"), "filter", F.lit(0).cast("long").alias("k1"), empty.cast("long").alias("k2"), empty.cast("long").alias("doc_id"))
    likely = marked.unionByName(tests).repartition("shard", "part").sortWithinPartitions("shard", "part", F.col("filter").isNull()).mapInArrow(tidy(pass_filter), "k1 long, k2 long, doc_id long")
    drops = likely.join(common, ["k1", "k2"]).where(F.col("doc_id") != F.col("keeper")).groupBy(F.col("doc_id").alias("_doc")).agg(F.collect_list(F.struct("k1", "k2")).alias("_drops"))

    def apply(batch: pa.RecordBatch) -> pa.RecordBatch:
        drops = batch.column("_drops").to_pylist()
        return result(batch, [_without(t, {(d["k1"], d["k2"]) for d in drop or ()}, least_chars) for t, drop in zip(utf8(batch), drops)])

    return per_batch(keep.join(drops, F.col("doc_id") == F.col("_doc"), "left").drop("_doc"), apply, schema)


def digests(result: DataFrame) -> DataFrame:
    return result.select("doc_id", "n_lines", "n_dropped", F.sha2(F.col("kept_text").cast("binary"), 256).alias("kept_sha256"))
