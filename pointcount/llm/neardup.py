"""Near-duplicate groups by SuperMinHash, banding, verification and union-find (operator 8).

1. One narrow pass gives each document the set of its word shingles (as 64-bit hashes), a digest of the set and a
   SuperMinHash signature: every shingle deals correlated ranks along one permutation of the slots, and a document
   stops as soon as no later rank can lower a slot.
2. Documents with equal sets are one class; only its representative (smallest id) goes on, so copies cost nothing more.
3. Bands of the signature give buckets. A bucket is cut into chunks that share the bucket's smallest id; in a chunk a
   spanning forest over signature agreement joins what may be similar. Where a bucket of several chunks has not become
   one component by that, its documents outside the bucket's largest component are compared with all others of the
   bucket, in cells of two chunks, so no pair of a bucket goes unseen. No pairs of a bucket are emitted.
4. Components of those forests are loose clusters. A cell gathers the full sets of a cluster's chunk (the whole cluster,
   for nearly all), and there links are confirmed on full sets, best agreement first, skipping pairs that union-find has
   already joined. Every pair of a cell that agrees enough is tested unless it is joined already. In clusters of several
   chunks the first documents of the confirmed components meet next, which joins the chunks of a family; last, what is
   still outside a cluster's largest component meets all of the cluster, in cells of two chunks. So a large family sends
   each set a few times, and only documents that stay apart are compared across chunks.
5. Cell forests are merged by alternating star contraction, written to the shared folder in each turn. Nodes of many
   edges get the one number they need by a broadcast, so their edges do not gather in one task. Few edges (``FEW``) are
   merged by one union-find on the driver, since turns over them cost only the starting of tasks.

The two settings that can lose a link are probabilistic: with 32 bands of 4, a pair at the threshold is missed with
probability 5e-6; a pair at the threshold agrees in under ``agree`` of the slots with a probability of the same order.

Defined results: no text or no words: empty set, linked with nothing; fewer than five words: the whole sequence is the
one shingle; null doc_id: counted, linked with nothing, kept; rows that repeat a doc_id are the same document and
should repeat its text.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import IDS_BYTES, among, id_text, mix64, per_batch, saved, sent_ids, tidy, utf8, window_hashes, word_hashes

WORDS, SLOTS, BANDS, PERCENT = 5, 128, 32, 75
AGREE = 0.58
CHUNK, CELL_BYTES = 1024, 48 << 20
#: Edges from which a node's are not shuffled to one task; there are at most two in ``HEAVY`` edges of such nodes.
HEAVY = 2000
#: Edges, 16 bytes each, that the driver merges itself.
FEW = 1 << 18
_SALT = np.uint64(0xA0761D6478BD642F)
_SALTS = np.arange(1, 257, dtype=np.uint64) * _SALT


def shingles(text: bytes, words: int = WORDS) -> np.ndarray:
    """Sorted distinct hashes of the word shingles of a text."""
    h, _, _ = word_hashes(text.lower())
    if len(h) == 0:
        return h
    if len(h) < words:
        return mix64(window_hashes(h, len(h)) ^ np.uint64(len(h)))
    return np.unique(window_hashes(h, words))


def super_minhash(elements: np.ndarray, slots: int = SLOTS) -> np.ndarray:
    """Smallest rank seen by each slot; a rank is the step (high bits) and a random fraction (low 53 bits)."""
    n = len(elements)
    best = np.full(slots, np.iinfo(np.uint64).max, np.uint64)
    if n == 0:
        return best
    order = None
    rows = np.arange(n)
    for step in range(slots):
        draw = mix64(elements + _SALTS[step])
        pick = step + (mix64(draw) % np.uint64(slots - step)).astype(np.int64)
        if step == 0:
            place = pick
        else:
            if order is None:  # only small sets get here with many elements left to place
                order = np.tile(np.arange(slots, dtype=np.uint8 if slots <= 256 else np.uint16), (n, 1))
                order[rows, first], order[:, 0] = 0, first
            place = order[rows, pick].astype(np.int64)
            order[rows, pick] = order[:, step]
            order[:, step] = place
        first = pick if step == 0 else first
        np.minimum.at(best, place, (np.uint64(step) << np.uint64(53)) | (draw >> np.uint64(11)))
        if best.max() < np.uint64(step + 1) << np.uint64(53):
            break
    return best


def marks_of(signature: np.ndarray) -> np.ndarray:
    """Two bytes of each slot: enough to compare signatures, and what the bands are made of."""
    return (mix64(signature) >> np.uint64(48)).astype(np.uint16)


def band_keys(marks: np.ndarray, bands: int = BANDS) -> np.ndarray:
    """Bucket of each band of each row of ``marks``."""
    rows = marks.reshape(len(marks), bands, -1).astype(np.uint64)
    h = np.tile(_SALTS[:bands], (len(marks), 1))
    for k in range(rows.shape[2]):
        h = mix64(h ^ (rows[:, :, k] + _SALTS[k]))
    return h.astype(np.int64)


def band_buckets(reps: DataFrame) -> DataFrame:
    """(doc_id, bucket) for each band; derived from the marks, so that tables hold those alone."""

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        keys = band_keys(_marks(batch.column("marks")))
        ids = np.repeat(batch.column("doc_id").to_numpy(), keys.shape[1])
        return pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(keys.ravel(), pa.int64())], ["doc_id", "bucket"])

    return per_batch(reps.select("doc_id", "marks"), run, "doc_id long, bucket long")


def signatures(docs: DataFrame, words: int = WORDS) -> DataFrame:
    """doc_id, n_shingles, digest of the set (d1, d2), marks of every document."""
    import xxhash

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        n, d1, d2, marks = [], [], [], []
        for text in utf8(batch):
            s = shingles(text, words)
            digest = xxhash.xxh3_128_digest(s.tobytes())
            n.append(len(s))
            d1.append(int.from_bytes(digest[:8], "little", signed=True))
            d2.append(int.from_bytes(digest[8:], "little", signed=True))
            marks.append(marks_of(super_minhash(s)).tobytes() if len(s) else b"")
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), *(pa.array(x, pa.int64()) for x in (n, d1, d2)), pa.array(marks, pa.binary())], ["doc_id", "n_shingles", "d1", "d2", "marks"])

    return per_batch(id_text(docs), run, "doc_id long, n_shingles long, d1 long, d2 long, marks binary")


class Forest:
    """Union-find over positions, with the smaller position as root."""

    def __init__(self, n: int) -> None:
        self.up = list(range(n))

    def root(self, i: int) -> int:
        up = self.up
        while up[i] != i:
            up[i] = up[up[i]]
            i = up[i]
        return i

    def join(self, i: int, j: int) -> bool:
        i, j = self.root(i), self.root(j)
        self.up[max(i, j)] = min(i, j)
        return i != j


def spanning(marks: np.ndarray, least: int) -> list[tuple[int, int, int]]:
    """Edges (i, j, agreement) of a spanning forest of greatest agreement, among pairs of at least ``least``."""
    n = len(marks)
    if n == 2:
        same = int((marks[0] == marks[1]).sum())
        return [(0, 1, same)] if same >= least else []
    edges = []
    best, source, out = np.full(n, -1), np.zeros(n, int), np.ones(n, bool)
    at = 0
    for _ in range(n):
        out[at], best[at] = False, -1
        same = np.where(out, (marks == marks[at]).sum(1), -1)
        better = same > best
        best[better], source[better] = same[better], at
        if not out.any():
            break
        nxt = int(best.argmax())
        if best[nxt] >= least:
            edges.append((int(source[nxt]), nxt, int(best[nxt])))
        else:
            nxt = int(out.argmax())
        at = nxt
    return edges


def grouped(batches: Iterator[pa.RecordBatch], keys: list[str]) -> Iterator[pa.Table]:
    """Runs of equal keys of a sorted partition, whatever the batches' ends."""
    held: list[pa.RecordBatch] = []
    last = None
    for batch in batches:
        if not batch.num_rows:
            continue
        columns = [batch.column(k).to_numpy(zero_copy_only=False) for k in keys]
        change = np.zeros(batch.num_rows, bool)
        for c in columns:
            change[1:] |= c[1:] != c[:-1]
        change[0] = last is not None and any(c[0] != x for c, x in zip(columns, last))
        last = [c[-1] for c in columns]
        cuts = [0, *np.flatnonzero(change).tolist(), batch.num_rows]
        for a, b in zip(cuts, cuts[1:]):
            if a in cuts[1:-1] and held or a == 0 and change[0] and held:
                yield pa.Table.from_batches(held)
                held = []
            if b > a:
                held.append(batch.slice(a, b - a))
    if held:
        yield pa.Table.from_batches(held)


def _marks(column: pa.Array | pa.ChunkedArray) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), np.uint16).reshape(-1, SLOTS)


def forests(buckets: DataFrame, agree: float) -> DataFrame:
    """Edges (lo, hi) of the forests of all bucket chunks."""
    least = int(np.ceil(agree * SLOTS))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lo, hi = [], []
        for t in grouped(batches, ["bucket", "chunk"]):
            if t.num_rows > 1:
                ids = t.column("doc_id").to_numpy()
                for i, j, _ in spanning(_marks(t.column("marks")), least):
                    if ids[i] != ids[j]:
                        lo.append(min(ids[i], ids[j]))
                        hi.append(max(ids[i], ids[j]))
            if len(lo) > 50_000:
                yield pa.RecordBatch.from_arrays([pa.array(lo, pa.int64()), pa.array(hi, pa.int64())], ["lo", "hi"])
                lo, hi = [], []
        yield pa.RecordBatch.from_arrays([pa.array(lo, pa.int64()), pa.array(hi, pa.int64())], ["lo", "hi"])

    return buckets.repartition("bucket", "chunk").sortWithinPartitions("bucket", "chunk", "doc_id").mapInArrow(tidy(run), "lo long, hi long")


def crossing(marks: np.ndarray, group: np.ndarray, first: np.ndarray, least: int) -> list[tuple[int, int]]:
    """Edges (i, j) that join the groups of a cell wherever a row of ``first`` agrees with a row of another group."""
    root, edges = group.copy(), []
    for i in np.flatnonzero(first).tolist():
        rest = np.flatnonzero(root != root[i])
        for j in rest[(marks[rest] == marks[i]).sum(1) >= least].tolist():
            if root[i] != root[j]:
                edges.append((i, j))
                root[root == root[j]] = root[i]
    return edges


def left_apart(large: DataFrame, reps: DataFrame, loose: DataFrame, agree: float, chunk: int) -> DataFrame:
    """Edges (lo, hi) among the pairs of ``large`` buckets (bucket, doc_id) that lie in different components of ``loose``.

    Pairs inside the largest component of a bucket need no test, so its documents meet only the chunks of the rest.
    """
    least = int(np.ceil(agree * SLOTS))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in grouped(batches, ["bucket", "i", "j"]):
            ids, group, own = (t.column(c).to_numpy() for c in ("doc_id", "component", "own"))
            found = crossing(_marks(t.column("marks")), group, own == t.column("i").to_numpy(), least)
            lo, hi = ([int(f(ids[i], ids[j])) for i, j in found] for f in (min, max))
            yield pa.RecordBatch.from_arrays([pa.array(lo, pa.int64()), pa.array(hi, pa.int64())], ["lo", "hi"])

    cells = apart_cells(large, loose, F.lit(chunk)).join(reps.select("doc_id", "marks"), "doc_id")
    return cells.repartition("bucket", "i", "j").sortWithinPartitions("bucket", "i", "j", "doc_id").mapInArrow(tidy(run), "lo long, hi long")


def apart_cells(large: DataFrame, loose: DataFrame, chunk: Column) -> DataFrame:
    """(bucket, i, j, own, doc_id, component): where documents of ``large`` (bucket, doc_id) meet that ``loose`` has left in
    different components, in cells of two chunks of about ``chunk`` documents."""
    placed = large.join(loose, "doc_id", "left").withColumn("component", F.coalesce("component", "doc_id"))
    sizes = placed.groupBy("bucket", "component").agg(F.count(F.lit(1)).alias("m"), F.max(chunk).alias("c"))
    most = sizes.groupBy("bucket").agg(F.sum("m").alias("n"), F.max("m").alias("m"), F.max_by("component", F.struct("m", "component")).alias("main"), F.max("c").alias("c")).where("n > m")
    rests, mains = F.ceil((F.col("n") - F.col("m")) / F.col("c")).cast("int"), F.ceil(F.col("m") / F.col("c")).cast("int")
    most = most.select("bucket", "main", rests.alias("rests"), mains.alias("mains"))
    within = F.col("component") == F.col("main")
    own = F.when(within, F.col("rests") + F.pmod(F.xxhash64("doc_id", "bucket"), "mains")).otherwise(F.pmod(F.xxhash64("doc_id", "bucket"), "rests")).cast("int")
    last = F.when(within, F.col("rests")).otherwise(F.col("rests") + F.col("mains")) - 1
    cells = placed.join(most, "bucket").withColumn("own", own).withColumn("other", F.explode(F.array_remove(F.sequence(F.lit(0), last), F.col("own"))))
    return cells.select("bucket", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "own", "doc_id", "component")


def met(rows: DataFrame, least: DataFrame, key: str) -> DataFrame:
    """``rows`` with ``m`` of their ``key`` from ``least`` (key, m, n: the key's number of rows)."""
    heavy = F.broadcast(least.where(F.col("n") > HEAVY).select(key, F.col("m").alias("_m")))  # one in ``HEAVY`` rows at most
    marked = rows.join(heavy, key, "left")
    light = marked.where("_m is null").drop("_m").join(least.where(F.col("n") <= HEAVY).select(key, "m"), key)
    return light.unionByName(marked.where("_m is not null").withColumnRenamed("_m", "m"))


def merged(edges: pa.Table) -> pa.Table:
    """(doc_id, component) of every end of ``edges`` that is not its component's smallest."""
    ids, at = np.unique(np.concatenate([edges.column(c).to_numpy() for c in ("lo", "hi")]), return_inverse=True)
    forest = Forest(len(ids))
    for i, j in at.reshape(2, -1).T.tolist():
        forest.join(i, j)
    root = np.array([forest.root(i) for i in range(len(ids))], np.int64)
    own = np.flatnonzero(root != np.arange(len(ids)))
    return pa.table({"doc_id": pa.array(ids[own], pa.int64()), "component": pa.array(ids[root[own]], pa.int64())})


def components(edges: DataFrame, name: str = "stars") -> DataFrame:
    """(doc_id, component) of every end of ``edges`` (lo < hi): large and small stars in turn until nothing moves."""
    now = saved(edges.select("lo", "hi").distinct(), name)
    if now.count() <= FEW:
        return now.sparkSession.createDataFrame(merged(now.toArrow()), "doc_id long, component long")  # size checked above
    state = None
    while True:
        seen = now.agg(F.count(F.lit(1)), F.sum(F.xxhash64("lo", "hi").cast("decimal(38,0)"))).first()
        if seen == state or not seen[0]:
            return now.select(F.col("hi").alias("doc_id"), F.col("lo").alias("component")).groupBy("doc_id").agg(F.min("component").alias("component"))
        state = seen
        both = now.select(F.col("hi").alias("u"), F.col("lo").alias("v")).unionByName(now.select(F.col("lo").alias("u"), F.col("hi").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m"), F.count(F.lit(1)).alias("n")).select("u", F.least("u", "m").alias("m"), "n")
        large = met(both, least, "u").where("v > u").select(F.col("m").alias("lo"), F.col("v").alias("hi")).distinct()
        least = large.groupBy("hi").agg(F.min("lo").alias("m"), F.count(F.lit(1)).alias("n"))
        small = met(large, least, "hi").where("lo != m").select(F.col("m").alias("lo"), F.col("lo").alias("hi"))
        now = saved(small.unionByName(least.select(F.col("m").alias("lo"), "hi")).distinct(), name)


def similar(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    """Whether 100 * intersection >= percent * union, on whole sets."""
    small, large = (a, b) if len(a) <= len(b) else (b, a)
    if 100 * len(small) < percent * len(large):
        return False
    at = np.searchsorted(large, small)
    at[at == len(large)] = 0
    both = int((large[at] == small).sum())
    return 100 * both >= percent * (len(a) + len(b) - both)


def cell_links(ids: np.ndarray, sets: list[np.ndarray], percent: int, least: int) -> list[tuple[int, int]]:
    """Star edges (root id, id) of the confirmed components of a cell."""
    marks = np.stack([marks_of(super_minhash(s)) for s in sets])
    sizes = np.array([len(s) for s in sets])
    forest = Forest(len(ids))
    for i, j, _ in sorted(spanning(marks, least), key=lambda e: -e[2]):
        if similar(sets[i], sets[j], percent):
            forest.join(i, j)
    root = np.array([forest.root(i) for i in range(len(ids))])
    if (root != root[0]).any():
        for i in range(len(ids)):
            rest = np.arange(i + 1, len(ids))
            rest = rest[(root[rest] != root[i]) & (100 * np.minimum(sizes[rest], sizes[i]) >= percent * np.maximum(sizes[rest], sizes[i]))]
            if len(rest):
                for j in rest[(marks[rest] == marks[i]).sum(1) >= least].tolist():
                    if root[i] != root[j] and similar(sets[i], sets[j], percent):
                        a, b = sorted((int(root[i]), int(root[j])))
                        root[root == b] = a
    return [(int(ids[r]), int(ids[i])) for i, r in enumerate(root.tolist()) if r != i]


def cell_edges(docs: DataFrame, cells: DataFrame, words: int, percent: int, agree: float, most_bytes: int = IDS_BYTES) -> DataFrame:
    """Confirmed edges (lo, hi) among the documents of each cell (bucket, i, j, doc_id).

    While the cells' ids fit ``most_bytes`` they go to every task and only those documents' sets are shuffled; beyond
    that, texts are joined with the ids.
    """
    least = int(np.ceil(agree * SLOTS))
    members = sent_ids(cells, most_bytes)

    def sets(batch: pa.RecordBatch) -> pa.RecordBatch:
        if members is not None:
            batch = batch.filter(pa.array(among(batch.column("doc_id"), members.value)))
        own = [shingles(t, words).tobytes() for t in utf8(batch)]
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(own, pa.binary())], ["doc_id", "set"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in grouped(batches, ["bucket", "i", "j"]):
            ids = t.column("doc_id").to_numpy()
            ids, first = np.unique(ids, return_index=True)
            raw = t.column("set").to_pylist()
            found = cell_links(ids, [np.frombuffer(raw[k], np.uint64) for k in first], percent, least)
            yield pa.RecordBatch.from_arrays([pa.array([f[0] for f in found], pa.int64()), pa.array([f[1] for f in found], pa.int64())], ["lo", "hi"])

    texts = id_text(docs)
    if members is None:
        texts = texts.join(cells.select("doc_id").distinct(), "doc_id", "left_semi")
    rows = per_batch(texts, sets, "doc_id long, set binary").join(cells.select("doc_id", "bucket", "i", "j"), "doc_id")
    return rows.repartition("bucket", "i", "j").sortWithinPartitions("bucket", "i", "j", "doc_id").mapInArrow(tidy(run), "lo long, hi long")


def links(docs: DataFrame, clusters: DataFrame, words: int, percent: int, agree: float, most_bytes: int = IDS_BYTES) -> DataFrame:
    """Confirmed edges among the documents of the loose clusters (doc_id, cluster, chunk, chunks, per)."""
    edges = lambda cells: cell_edges(docs, cells, words, percent, agree, most_bytes)
    own = clusters.select(F.col("cluster").alias("bucket"), F.col("chunk").alias("i"), F.col("chunk").alias("j"), "doc_id")
    found = edges(own)
    many = clusters.where("chunks > 1")
    if many.isEmpty():
        return found
    found = saved(found, "links-within")
    placed = many.join(components(found, "within"), "doc_id", "left").select("cluster", "per", F.coalesce("component", "doc_id").alias("doc_id")).distinct()
    size = placed.groupBy("cluster").agg(F.ceil(F.count(F.lit(1)) / F.max("per")).cast("int").alias("parts"))
    firsts = placed.join(size, "cluster").withColumn("own", F.pmod(F.xxhash64("doc_id"), "parts").cast("int"))
    other = F.explode(F.when(F.col("parts") == 1, F.array(F.lit(0))).otherwise(F.array_remove(F.sequence(F.lit(0), F.col("parts") - 1), F.col("own"))))
    firsts = firsts.withColumn("other", other).select(F.col("cluster").alias("bucket"), F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "doc_id")
    found = saved(found.unionByName(edges(saved(firsts, "firsts"))), "links-of-firsts")
    apart = saved(apart_cells(many.select(F.col("cluster").alias("bucket"), "doc_id", "per"), components(found, "confirmed"), F.col("per")), "cells-apart")
    return found if apart.isEmpty() else found.unionByName(edges(apart))


def near_duplicates(docs: DataFrame, words: int = WORDS, percent: int = PERCENT, agree: float = AGREE, chunk: int = CHUNK, most_bytes: int = IDS_BYTES) -> DataFrame:
    """doc_id, n_shingles, component_id, kept of every row of ``docs``."""
    sig = saved(signatures(docs, words), "signatures")
    known = sig.where("doc_id is not null and n_shingles > 0")
    classes = known.groupBy("d1", "d2").agg(F.min("doc_id").alias("rep"))
    whole = known.join(classes.select(F.col("d1").alias("e1"), F.col("d2").alias("e2"), "rep"), (F.col("doc_id") == F.col("rep")) & (F.col("d1") == F.col("e1")) & (F.col("d2") == F.col("e2")), "left_semi")
    reps = saved(whole.select("doc_id", "n_shingles", "marks"), "representatives")
    each = band_buckets(reps)
    many = each.groupBy("bucket").agg(F.count(F.lit(1)).alias("n"), F.min("doc_id").alias("hub")).where("n > 1")
    parts = F.ceil(F.col("n") / chunk).cast("int")
    held = each.join(many, "bucket").select("bucket", "doc_id", parts.alias("parts"), "hub")
    dealt = F.when(F.col("doc_id") == F.col("hub"), F.sequence(F.lit(0), F.col("parts") - 1)).otherwise(F.array(F.pmod(F.xxhash64("doc_id"), F.col("parts")).cast("int")))
    buckets = held.join(reps.select("doc_id", "marks"), "doc_id").select("bucket", F.explode(dealt).alias("chunk"), "doc_id", "marks")
    loose = components(forests(buckets, agree), "loose")
    large = held.where("parts > 1").select("bucket", "doc_id")
    if not large.isEmpty():
        loose = saved(loose, "first-clusters")
        apart = saved(left_apart(large, reps, loose, agree, chunk), "left-apart")
        if not apart.isEmpty():
            loose = components(apart.unionByName(loose.select(F.col("component").alias("lo"), F.col("doc_id").alias("hi"))), "loose")
    loose = saved(loose.unionByName(loose.select(F.col("component").alias("doc_id"), "component").distinct()).join(reps.select("doc_id", "n_shingles"), "doc_id").dropDuplicates(["doc_id"]), "clusters")
    size = loose.groupBy("component").agg(F.count(F.lit(1)).alias("n"), F.sum(8 * F.col("n_shingles")).alias("b"))
    chunks = F.greatest(F.ceil(F.col("n") / chunk), F.ceil(F.col("b") / CELL_BYTES)).cast("int")
    chunks = F.when((F.col("n") <= 2 * chunk) & (F.col("b") <= 2 * CELL_BYTES), 1).otherwise(chunks)
    per = F.greatest(F.lit(1), F.floor(F.col("n") / chunks)).cast("int")
    clusters = loose.join(size, "component").select("doc_id", F.col("component").alias("cluster"), chunks.alias("chunks"), per.alias("per")).withColumn("chunk", F.pmod(F.xxhash64("doc_id"), F.col("chunks")).cast("int"))
    clusters = saved(clusters, "members")
    joined = components(links(docs, clusters, words, percent, agree, most_bytes), "links")
    of_class = classes.join(joined.select(F.col("doc_id").alias("rep"), "component"), "rep", "left").select("d1", "d2", F.coalesce("component", "rep").alias("component_id"))
    out = sig.where("n_shingles > 0").select("doc_id", "n_shingles", "d1", "d2").join(of_class, ["d1", "d2"], "left").select("doc_id", "n_shingles", "component_id")
    alone = sig.where("n_shingles = 0").select("doc_id", "n_shingles", F.lit(None).cast("long").alias("component_id"))
    out = out.unionByName(alone).withColumn("component_id", F.when(F.col("doc_id").isNotNull(), F.coalesce("component_id", "doc_id")))
    return out.select("doc_id", "n_shingles", "component_id", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)).alias("kept"))
