"""Approximate nearest neighbours by a permutation index (operator 5).

A vector is represented by its ``posted`` nearest pivots in order. The index is a written table of vectors with their
orders, made once in a narrow pass over all rows. A segment of it (what a task reads, ``segment`` vectors at most) lays
the orders out as inverted files, for each pivot the rows that post it and its place there. A query walks the files of
its own ``posted`` nearest pivots only, which gives the footrule distance (of orders that end after ``posted`` places) of
all rows that share a pivot with it; the best ``share`` of the segment, all ties included, is reranked by exact Euclidean
distance, and segments' best are merged. Vectors are never shuffled. Queries go out in passes of ``pass_bytes`` bytes at
most, so what a task gets is bounded; pivots come from a sample of bounded size (the ``4 * pivots`` smallest hashes of
vec_id).

Defined results: vectors that are null, zero, of another length than the pivots, or hold null or non-finite
components take no part; null vec_id: no part; equal distances: the smaller vec_id first; rows that repeat a vec_id
are candidates of their own, but never of their own id, and the first of them by its components is the query; fewer
candidates than asked for: all of them; an empty table: no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import saved, tidy

PIVOTS, POSTED, SHARE, LEAST = 256, 80, 0.1, 256
SEGMENT, PASS_BYTES = 1 << 14, 64 << 20


def usable(ids: list, vectors: pa.Array, dim: int | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Ids and double-precision vectors of the rows that take part."""
    keep_ids, rows = [], []
    for i, v in zip(ids, vectors.to_pylist() if vectors.null_count or not len(vectors) or vectors.flatten().null_count else list(_dense(vectors))):
        if i is None or v is None or len(v) == 0 or (dim and len(v) != dim):
            continue
        if not isinstance(v, np.ndarray):
            if any(x is None for x in v):
                continue
            v = np.array(v, np.float64)
        if np.isfinite(v).all() and v.any():
            keep_ids.append(i)
            rows.append(v)
    return np.array(keep_ids, np.int64), np.stack(rows) if rows and len({len(r) for r in rows}) == 1 else np.array(rows, object)


def _dense(vectors: pa.Array) -> Iterator[np.ndarray]:
    flat = vectors.flatten().to_numpy(zero_copy_only=False).astype(np.float64)
    ends = np.cumsum(pa.compute.list_value_length(vectors).to_numpy(zero_copy_only=False))
    return (flat[a:b] for a, b in zip([0, *ends[:-1]], ends))


def orders(x: np.ndarray, pivots: np.ndarray, posted: int) -> np.ndarray:
    """The ``posted`` nearest pivots of each vector, nearest first (ties to the earlier pivot)."""
    distance = (pivots * pivots).sum(1) - 2 * (x @ pivots.T)
    return np.argsort(distance, axis=1, kind="stable")[:, :posted].astype(np.int16)


class Segment:
    """Inverted files over the rows of a segment."""

    def __init__(self, ids: np.ndarray, x: np.ndarray, near: np.ndarray, pivots: int) -> None:
        self.ids, self.x, self.posted = ids, x, near.shape[1]
        order = np.argsort(near, axis=None, kind="stable")
        self.rows, self.places = (order // self.posted).astype(np.int32), (order % self.posted).astype(np.int32)
        self.begin = np.concatenate([[0], np.cumsum(np.bincount(near.ravel(), minlength=pivots))])

    def shared(self, near: np.ndarray) -> np.ndarray:
        """How far each row's footrule distance to an order falls below that of a row without a common pivot."""
        files = [slice(self.begin[p], self.begin[p + 1]) for p in near.tolist()]
        rows = np.concatenate([self.rows[f] for f in files])
        # Both orders lose the distance to the end; what stays is the difference of the two places.
        gain = np.concatenate([2 * (self.posted - np.maximum(self.places[f], k)) for k, f in enumerate(files)])
        return np.bincount(rows, gain, minlength=len(self.ids))

    def search(self, qid: int, v: np.ndarray, near: np.ndarray, k: int, share: float, least: int) -> list[tuple[int, int, float]]:
        """(query_id, vec_id, distance) of the best ``k`` rows."""
        wanted = max(least, int(np.ceil(share * len(self.ids))))
        rows = np.arange(len(self.ids))
        if len(rows) > wanted:
            gain = self.shared(near)
            rows = np.flatnonzero(gain >= np.partition(gain, len(gain) - wanted)[len(gain) - wanted])
        rows = rows[self.ids[rows] != qid]
        gap = self.x[rows] - v
        distance = np.sqrt((gap * gap).sum(1))
        if len(rows) > k:
            some = distance <= np.partition(distance, k - 1)[k - 1]
            rows, distance = rows[some], distance[some]
        best = np.lexsort((self.ids[rows], distance))[:k]
        return [(qid, int(self.ids[rows[b]]), float(distance[b])) for b in best]


def drawn_pivots(rows: DataFrame, pivots: int) -> np.ndarray:
    sample = rows.orderBy(F.xxhash64("vec_id"), "vec_id").limit(4 * pivots).toArrow()
    _, drawn = usable(*columns_of(sample))
    if len(drawn) == 0:
        return np.empty((0, 0))
    lengths = [len(v) for v in drawn]
    dim = max(set(lengths), key=lambda n: (lengths.count(n), n))
    return np.array(list({v.tobytes(): v for v in drawn if len(v) == dim}.values())[:pivots], np.float64)


def columns_of(table: pa.Table) -> tuple[list, pa.Array]:
    return table.column("vec_id").to_pylist(), table.column("embedding").combine_chunks() if table.num_rows else pa.array([], pa.list_(pa.float64()))


def index(rows: DataFrame, points: np.ndarray, posted: int) -> DataFrame:
    """(vec_id, vector, near) of every row that takes part: components as doubles and the order as 16-bit numbers."""
    dim = points.shape[1]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 4096):
                piece = batch.slice(at, 4096)
                ids, x = usable(piece.column("vec_id").to_pylist(), piece.column("embedding"), dim)
                if len(ids):
                    near = orders(x, points, posted)
                    yield pa.RecordBatch.from_arrays([pa.array(ids), *(pa.array([r.tobytes() for r in m], pa.binary()) for m in (x, near))], ["vec_id", "vector", "near"])

    return saved(rows.mapInArrow(tidy(run), "vec_id long, vector binary, near binary"), "permutation-index")


def arrays(table: pa.Table | pa.RecordBatch, dim: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    whole = lambda name, kind, n: np.frombuffer(b"".join(table.column(name).to_pylist()), kind).reshape(-1, n)
    near = whole("near", np.int16, len(table.column("near")[0].as_py()) // 2)
    return table.column("vec_id").to_numpy(), whole("vector", np.float64, dim), near


def nearest(vectors: DataFrame, k: int = 10, every: int = 100, pivots: int = PIVOTS, posted: int = POSTED, share: float = SHARE, least: int = LEAST, segment: int = SEGMENT, pass_bytes: int = PASS_BYTES) -> DataFrame:
    """query_id, rank, vec_id, score: the ``k`` nearest found of each row whose id is divisible by ``every``."""
    spark = vectors.sparkSession
    rows = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("embedding")).where("vec_id is not null and embedding is not null")
    points = drawn_pivots(rows, pivots)
    if not len(points):
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    dim, posted = points.shape[1], min(posted, len(points))
    built = index(rows, points, posted)
    asked = built.where(F.col("vec_id") % every == 0).groupBy("vec_id").agg(F.min_by(F.struct("vector", "near"), "vector").alias("q")).select("vec_id", "q.vector", "q.near")
    passes = max(1, -(-asked.count() * (8 * dim + 2 * posted + 8) // pass_bytes))
    found = None
    for p in range(passes):
        part = asked.where(F.pmod(F.xxhash64("vec_id"), F.lit(passes)) == p).toArrow()  # about ``pass_bytes``
        if not part.num_rows:
            continue
        sent = spark.sparkContext.broadcast(arrays(part, dim))

        def run(batches: Iterator[pa.RecordBatch], sent=sent) -> Iterator[pa.RecordBatch]:
            q_ids, q, q_near = sent.value
            held: list[pa.RecordBatch] = []

            def search() -> Iterator[pa.RecordBatch]:
                own = Segment(*arrays(pa.Table.from_batches(held), dim), len(points))
                held.clear()
                for at in range(0, len(q_ids), 4096):
                    got = [x for i in range(at, min(at + 4096, len(q_ids))) for x in own.search(int(q_ids[i]), q[i], q_near[i], k, share, least)]
                    columns = list(zip(*got)) or [(), (), ()]
                    yield pa.RecordBatch.from_arrays([pa.array(columns[0], pa.int64()), pa.array(columns[1], pa.int64()), pa.array(columns[2], pa.float64())], ["query_id", "vec_id", "score"])

            for batch in batches:
                for at in range(0, batch.num_rows, segment):
                    piece = batch.slice(at, segment)
                    if held and sum(h.num_rows for h in held) + piece.num_rows > segment:
                        yield from search()
                    if piece.num_rows:
                        held.append(piece)
            if held:
                yield from search()

        rank = F.row_number().over(Window.partitionBy("query_id").orderBy("score", "vec_id"))
        own = built.mapInArrow(tidy(run), "query_id long, vec_id long, score double").withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
        if passes == 1:
            return own
        own = saved(own, "neighbours")  # a pass is done before the next one's queries go out
        sent.unpersist()
        found = own if found is None else found.unionByName(own)
    return found if found is not None else spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
