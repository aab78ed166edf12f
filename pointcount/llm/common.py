"""Helpers shared by the corpus operators: shared storage, batches, bounded caches, hashing."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_OWN_DIR: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """Folder that the driver and all executors see: ``spark.checkpoint.dir`` of the session.

    A temporary folder stands in only where the setting is absent (single-machine tests).
    """
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if named:
        return named.rstrip("/")
    if not _OWN_DIR:
        _OWN_DIR.append("file://" + tempfile.mkdtemp(prefix="corpus-ops-"))
    return _OWN_DIR[0]


def saved(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: cuts the lineage, survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def documents(spark: SparkSession, sf_dir: str, table: str = "documents") -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def id_text(docs: DataFrame) -> DataFrame:
    """The two columns that text operators read; clashing extra columns are pruned at the scan."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))


def utf8(batch: pa.RecordBatch, column: str = "text") -> list[bytes]:
    """Texts of a batch as UTF-8 bytes; null counts as empty."""
    return [b"" if x is None else x for x in batch.column(column).cast(pa.binary()).to_pylist()]


#: Bytes of a batch that are worked on at once.
SLICE_BYTES = 8 << 20


def slices(batch: pa.RecordBatch, most: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """The batch in runs of rows of about ``most`` bytes, so that copies of its texts stay small."""
    step = max(1, batch.num_rows // max(1, -(-batch.nbytes // most)))
    for at in range(0, batch.num_rows, step):
        yield batch.slice(at, step)


def release_memory() -> None:
    """Give memory that earlier batches have freed back to the system: Python workers outlive their tasks."""
    import ctypes

    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:  # only in the GNU C library
        trim(0)


def tidy(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """``run``, releasing memory at the end of the task."""

    def tidied(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(batches)
        finally:
            release_memory()

    return tidied


def per_batch(df: DataFrame, fn: Callable[[pa.RecordBatch], pa.RecordBatch | dict | None], schema: str) -> DataFrame:
    """Narrow map over Arrow batches; memory is one batch and the result of a slice of it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch):
                out = fn(part)
                if out is not None:
                    yield out

    return df.mapInArrow(tidy(run), schema)


#: Ids that are sent to every task, eight bytes each; more of them are joined by a shuffle.
IDS_BYTES = 32 << 20


def sent_ids(ids: DataFrame, most_bytes: int = IDS_BYTES):
    """The distinct non-null ``doc_id`` of a written table as a sorted array for all tasks, or None if they are too many."""
    ids = ids.where("doc_id is not null").select("doc_id").distinct()
    if 8 * ids.count() > most_bytes:
        return None
    return ids.sparkSession.sparkContext.broadcast(np.sort(ids.toArrow().column(0).to_numpy()))  # size checked above


def among(ids: pa.Array, known: np.ndarray) -> np.ndarray:
    """Mask of the ids that stand in the sorted array ``known``; null never does."""
    if not len(known):
        return np.zeros(len(ids), bool)
    values = ids.cast(pa.int64()).fill_null(0).to_numpy(zero_copy_only=False)
    at = np.minimum(np.searchsorted(known, values), len(known) - 1)
    return (known[at] == values) & ids.is_valid().to_numpy(zero_copy_only=False)


class Generations(dict):
    """Cache bounded to two generations of ``size`` entries.

    A full generation becomes the old one; entries that are asked for again move back to the young one.
    Subclasses give ``make(key)``; keys longer than ``longest`` are computed and not kept.
    """

    longest = 48

    def __init__(self, size: int = 250_000) -> None:
        super().__init__()
        self.size, self.old = size, {}

    def make(self, key):
        raise NotImplementedError

    def __missing__(self, key):
        value = self.old.get(key)
        if value is None:
            value = self.make(key)
            if len(key) > self.longest:
                return value
        if len(self) >= self.size:
            self.old = dict(self)
            self.clear()
        self[key] = value
        return value


_M1, _M2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
_GOLD = np.uint64(0x9E3779B97F4A7C15)


def mix64(x: np.ndarray) -> np.ndarray:
    """The splitmix64 finaliser on unsigned 64-bit arrays."""
    x = (x ^ (x >> np.uint64(30))) * _M1
    x = (x ^ (x >> np.uint64(27))) * _M2
    return x ^ (x >> np.uint64(31))


_BLOCK = 1 << 18
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_BYTE = mix64(np.arange(1, 257, dtype=np.uint64) * _GOLD)
_BASE = 0xD1342543DE82EF95
_POWERS: list[np.ndarray] = []


def _powers() -> list[np.ndarray]:
    if not _POWERS:
        for base in (_BASE, pow(_BASE, -1, 1 << 64)):
            p = np.full(_BLOCK + 1, base, np.uint64)
            p[0] = 1
            _POWERS.append(np.multiply.accumulate(p))
    return _POWERS


def word_hashes(text: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """64-bit hashes of the words ``[^\\x20\\x09-\\x0D]+`` of a text, in order, with their byte starts and ends.

    A word's hash is a polynomial in random values of its bytes, taken as a difference of prefix sums, so all words
    of a block are hashed by a few array operations and no word becomes a Python object.
    """
    found, at = [], 0
    while at < len(text):
        end = len(text)
        if end - at > _BLOCK:
            end = at + _BLOCK
            while end > at and text[end - 1] not in b" \t\n\v\f\r":
                end -= 1
            if end == at:  # a word longer than a block, hashed alone
                import xxhash

                found.append(_long_word(text, at, xxhash))
                at = int(found[-1][2][0])
                continue
        a = np.frombuffer(text, np.uint8, end - at, at)
        space = np.ones(len(a) + 2, bool)
        space[1:-1] = _SPACE[a]
        edges = np.flatnonzero(space[1:] != space[:-1])
        starts, ends = edges[::2], edges[1::2]
        powers, inverse = _powers()
        sums = np.zeros(len(a) + 1, np.uint64)
        np.cumsum(_BYTE[a] * powers[: len(a)], out=sums[1:])
        h = mix64((sums[ends] - sums[starts]) * inverse[starts] + (ends - starts).astype(np.uint64) * _M2)
        if at == 0 and end == len(text):
            return h, starts, ends
        found.append((h, starts + at, ends + at))
        at = end
    if not found:
        return np.empty(0, np.uint64), np.empty(0, np.int64), np.empty(0, np.int64)
    return tuple(np.concatenate(x) for x in zip(*found))


def _long_word(text: bytes, at: int, xxhash) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    import re

    end = re.compile(rb"[\x20\x09-\x0D]").search(text, at)
    end = end.start() if end else len(text)
    return np.array([xxhash.xxh3_64_intdigest(memoryview(text)[at:end])], np.uint64), np.array([at]), np.array([end])


def window_hashes(words: np.ndarray, n: int) -> np.ndarray:
    """Hash of each run of ``n`` word hashes, in order."""
    if len(words) < n:
        return np.empty(0, np.uint64)
    h = words[: len(words) - n + 1].copy()
    with np.errstate(over="ignore"):
        for k in range(1, n):
            h = h * _GOLD + words[k : len(words) - n + 1 + k]
        return mix64(h)
