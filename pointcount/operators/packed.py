"""Pair streams of documents without a row for each pair: runs of fingerprints, folded and measured where they meet.

A task reads documents, numbers its words, and makes the window pairs of a run of documents as arrays. Each distinct pair
is digested once a run. What is shuffled is one row for each run and slice of shards: the slice's fingerprints in stream
order, eight bytes an update, with the documents they come from. All updates of an item meet in one slice, with all
items of its shard, so exact counts, the fold and the estimates need no other exchange. Chunks of the corpus are
independent, so they go in passes whose shuffle files are dropped one after the other.

Rankings need the words of a pair beside its estimate. Where the vocabulary fits a bound it goes to every task, and runs
hold numbers of pairs that follow the order of the items; a slice digests its distinct pairs again.
"""

from __future__ import annotations

import ctypes
import hashlib
import math
from collections.abc import Iterator
from contextlib import contextmanager
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import LIMBS, PRIME, coefficients
from ..sources.io import shared_scratch, written
from ..spec import SketchSpec
from .sequential import Grid, counters, threshold
from .sketch import CELLS
from .streams import SENTENCE_END

#: Pairs that a task makes at once, updates of a slice, updates of a pass, and digests that stay in a core's cache.
RUN, SLICE, PASS, CACHED = 1 << 21, 1 << 21, 1 << 25, 1 << 14
SIDE = 4  # the fewest shards whose updates are worth an array operation
VOCABULARY = 96 << 20  # bytes of words and margins that go to every task
BLOCK = 1 << 18  # counters of an additive grid that are summed together
PROBED = 1 << 23  # counters of a grid that are asked for in one pass of the corpus
_SINES = [int(abs(math.sin(i + 1)) * 2**32) & 0xFFFFFFFF for i in range(64)]
_TURNS = [[7, 12, 17, 22], [5, 9, 14, 20], [4, 11, 16, 23], [6, 10, 15, 21]]
_START = (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)
LONGEST = 55  # bytes of a message of one block


def digest(blocks: np.ndarray) -> np.ndarray:
    """The first 60 bits of the MD5 digests of padded messages of one block each, as (16, n) words."""
    out, used = np.empty(blocks.shape[1], np.int64), blocks.any(axis=1)
    for begin in range(0, blocks.shape[1], CACHED):
        x = blocks[:, begin : begin + CACHED]
        a, b, c, d = (np.full(x.shape[1], v, np.uint32) for v in _START)
        f, t = np.empty_like(a), np.empty_like(a)
        for i in range(64):
            kind = i // 16
            if kind == 0:
                np.bitwise_xor(c, d, out=f)
                np.bitwise_and(f, b, out=f)
                np.bitwise_xor(f, d, out=f)
                g = i
            elif kind == 1:
                np.bitwise_xor(b, c, out=f)
                np.bitwise_and(f, d, out=f)
                np.bitwise_xor(f, c, out=f)
                g = (5 * i + 1) % 16
            elif kind == 2:
                np.bitwise_xor(b, c, out=f)
                np.bitwise_xor(f, d, out=f)
                g = (3 * i + 5) % 16
            else:
                np.invert(d, out=f)
                np.bitwise_or(f, b, out=f)
                np.bitwise_xor(f, c, out=f)
                g = 7 * i % 16
            np.add(f, a, out=f)
            np.add(f, np.uint32(_SINES[i]), out=f)
            if used[g]:
                np.add(f, x[g], out=f)
            turn = _TURNS[kind][i % 4]
            np.left_shift(f, np.uint32(turn), out=t)
            np.right_shift(f, np.uint32(32 - turn), out=f)
            np.bitwise_or(f, t, out=f)
            np.add(f, b, out=f)
            a, d, c, b, f = d, c, b, f, a  # the spent array is the next round's
        high = (a + np.uint32(_START[0])).byteswap().astype(np.uint64) << np.uint64(32)
        out[begin : begin + CACHED] = ((high | (b + np.uint32(_START[1])).byteswap()) >> np.uint64(4)).astype(np.int64)
    return out


def padded(raw: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Words of up to ``LONGEST`` bytes as rows of 64 bytes, others as zeros, and the sizes of all."""
    edges = np.frombuffer(raw.buffers()[1], np.int64)[raw.offset : raw.offset + len(raw) + 1]
    data, size = np.frombuffer(raw.buffers()[2] or b"", np.uint8), np.diff(edges)
    table = np.zeros((len(raw), 64), np.uint8)
    short = np.flatnonzero(size <= LONGEST)
    row = np.repeat(short, size[short])
    place = np.arange(len(row)) - np.repeat(np.cumsum(size[short]) - size[short], size[short])
    table[row, place] = data[edges[row] + place]
    return table, size


def columns_of(table: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(table.view(np.uint32).T)


def pair_fingerprints(words: pa.Array, low: np.ndarray, high: np.ndarray) -> np.ndarray:
    """Fingerprints of ``words[low]``, the separator, ``words[high]``."""
    raw = words.cast(pa.large_binary())
    table, size = padded(raw)
    short = np.flatnonzero(size < LONGEST)
    # First words with the separator behind them; second ones with the bit that ends a message, at each place in four bytes.
    first_words, second_words = table.copy(), []
    first_words[short, size[short]] = 1
    first_words = columns_of(first_words)
    table[short, size[short]] = 0x80
    for r in range(4):
        moved = np.zeros_like(table)
        moved[:, r:] = table[:, : 64 - r]
        second_words.append(columns_of(moved))
    total = size[low] + size[high] + 1
    out = np.empty(len(low), np.int64)
    for i in np.flatnonzero(total > LONGEST).tolist():
        whole = raw[int(low[i])].as_py() + b"\x01" + raw[int(high[i])].as_py()
        out[i] = int(hashlib.md5(whole, usedforsecurity=False).hexdigest()[:15], 16)
    fits = np.flatnonzero(total <= LONGEST)
    # By the sizes of both words, so a block gathers little more than its words.
    order = fits[np.argsort((size[low[fits]] << 6 | size[high[fits]]).astype(np.uint16), kind="stable")]
    first = size[low[order]]
    cuts = [0, *(np.flatnonzero(np.diff(first)) + 1).tolist(), len(order)]
    for a, b in zip(cuts, cuts[1:]):
        for begin in range(a, b, CACHED):
            own = order[begin : min(b, begin + CACHED)]
            one, two, x = low[own], high[own], np.zeros((16, len(own)), np.uint32)
            q, r = divmod(int(first[begin]) + 1, 4)
            for j in range(q + (r > 0)):
                np.take(first_words[j], one, out=x[j])
            second = second_words[r]
            for j in range(min(14 - q, (r + int(size[high[own[-1]]])) // 4 + 1)):
                x[q + j] |= second[j][two]
            x[14] = total[own] * 8
            out[own] = digest(x)
    return out


def pair_names(words: pa.Array, low: np.ndarray, high: np.ndarray) -> np.ndarray:
    """Numbers of 63 bits that tell pairs apart, from digests of the words; cheaper than fingerprints."""
    raw = words.cast(pa.large_binary())
    table, size = padded(raw)
    short = np.flatnonzero(size <= LONGEST)
    table[short, size[short]] = 0x80
    x = columns_of(table)
    x[14] = size * 8
    each = digest(x).astype(np.uint64)
    for i in np.flatnonzero(size > LONGEST).tolist():
        each[i] = int(hashlib.md5(raw[i].as_py(), usedforsecurity=False).hexdigest()[:15], 16)
    return ((each[low] * np.uint64(0x9E3779B97F4A7C15) + each[high] * np.uint64(0xC2B2AE3D27D4EB4F)) >> np.uint64(1)).astype(np.int64)


def ordered(values: np.ndarray, bits: int) -> tuple[np.ndarray, np.ndarray]:
    """The order of values of 60 bits and the values in it: sorted by what of them stands beside their places, then runs
    that are equal in that alone."""
    cut = max(0, 60 + bits - 63)
    if len(values) and int(values.max()) >> 60:
        order = np.argsort(values)
        return order, values[order]
    both = values >> cut << bits
    both |= np.arange(len(values))
    both.sort()
    order = both & ((1 << bits) - 1)
    both >>= bits
    out = values[order]
    wrong = np.flatnonzero(out[1:] < out[:-1])
    for head in np.unique(both[wrong]).tolist():
        a, b = np.searchsorted(both, [head, head + 1]).tolist()
        own = np.argsort(out[a:b], kind="stable")
        order[a:b], out[a:b] = order[a:b][own], out[a:b][own]
    return order, out


def numbered(values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct values in rising order, and for each value its number among them. Values are not negative."""
    bits = len(values).bit_length()
    if len(values) and int(values.max()) < 1 << (63 - bits):  # values with their places, sorted without a permutation
        both = values.astype(np.int64) << bits
        both |= np.arange(len(values))
        both.sort()
        order = both & ((1 << bits) - 1)
        both >>= bits
    else:
        order, both = ordered(values, bits)
    new = np.ones(len(both), bool)
    np.not_equal(both[1:], both[:-1], out=new[1:])
    number = np.empty(len(both), np.int32 if len(both) < 1 << 31 else np.int64)
    number[order] = np.cumsum(new, dtype=number.dtype) - 1
    return both[new], number


def form(fp: np.ndarray, seed: int, use: str, k: int) -> np.ndarray:
    """The affine form of ``hashing.affine`` over fingerprints."""
    a = coefficients(seed, use, k)
    out = np.full(len(fp), a[0], np.int64)
    for begin in range(0, len(fp), CACHED):
        x, y = fp[begin : begin + CACHED], out[begin : begin + CACHED]
        for i in range(LIMBS):
            y += a[i + 1] * ((x >> (20 * (LIMBS - 1 - i))) & ((1 << 20) - 1))
        y -= y // PRIME * PRIME  # faster than a remainder
    return out


def place_in(fp: np.ndarray, spec: SketchSpec, k: int) -> np.ndarray:
    """The column of row ``k``, or the cell of a flat array."""
    out = form(fp, spec.seed, "flat" if spec.family == "flat" else "row", k)
    out -= out // spec.width * spec.width
    return out


def sign_in(fp: np.ndarray, spec: SketchSpec, k: int) -> np.ndarray:
    return 1 - 2 * (form(fp, spec.seed, "sign", k) & 1)


def shard_numbers(fp: np.ndarray, spec: SketchSpec) -> np.ndarray:
    return form(fp, spec.seed, "shard", 0) % spec.parts if spec.layout == "sharded" else np.zeros(len(fp), np.int64)


def cells(fp: np.ndarray, spec: SketchSpec) -> np.ndarray:
    """Signed cell numbers as ``hashing.cell_numbers`` gives them, a row for each fingerprint."""
    out = np.empty((len(fp), spec.d), np.int64)
    for k in range(spec.d):
        out[:, k] = place_in(fp, spec, k) + 1 + (0 if spec.family == "flat" else k * spec.width)
        if spec.signed:
            out[:, k] *= sign_in(fp, spec, k)
    return out


def answers(seen: np.ndarray, sums: np.ndarray | int | None, spec: SketchSpec) -> np.ndarray:
    """The query rule of ``estimate.answered`` over sign-restored cells (n, d) and the sums of their rows."""
    if spec.query == "signed":
        return medians(seen.T)
    least = reduce(np.minimum, seen.T).astype(np.float64)
    if spec.query == "min":
        return least
    cleaned = medians((seen - (sums - seen) / (spec.width - 1)).T)
    return np.minimum(cleaned, least) if spec.capped else cleaned


# Documents as nested token lists, and their pairs as runs.


def token_lists(docs: DataFrame, chunks: int = 10) -> DataFrame:
    """doc_id, chunk, tokens of each sentence; one row a document."""
    split = F.split(F.lower(F.col("text")), SENTENCE_END)
    lists = F.transform(split, lambda s: F.regexp_extract_all(s, F.lit(r"(\p{L}+)"), F.lit(1)))
    return docs.where("text is not null").select("doc_id", F.pmod("doc_id", F.lit(chunks)).cast("int").alias("chunk"), lists.alias("sentences"))


def split_once(lists: DataFrame, size: int) -> DataFrame:
    """doc_id, pairs (their number), lines (sentences of two tokens at least, which others have no pairs of), chunk: in the
    shared folder, each chunk in files of its own, so that passes neither split texts again nor read other chunks."""
    one = lambda n: sum((F.greatest(n - o, F.lit(0)) for o in range(1, size)), F.lit(0)).cast("bigint")
    pairs = F.aggregate("sentences", F.lit(0).cast("bigint"), lambda a, s: a + one(F.size(s)))
    lines = F.array_join(F.transform("sentences", lambda s: F.array_join(s, " ")), "\n")
    long = lists.select("doc_id", "chunk", F.filter("sentences", lambda s: F.size(s) > 1).alias("sentences"))
    out, path = long.select("doc_id", pairs.alias("pairs"), lines.alias("lines"), "chunk"), shared_scratch(lists.sparkSession, "token-lines")
    out.write.option("compression", "zstd").partitionBy("chunk").parquet(path)
    return lists.sparkSession.read.schema(out.schema).parquet(path).where("pairs > 0")


def from_lines(lines: pa.Array) -> pa.Array:
    """Token lists of each sentence."""
    sentences = pc.split_pattern(lines, "\n")
    return pa.ListArray.from_arrays(sentences.offsets, pc.split_pattern(sentences.flatten(), " "))


def pair_totals(lists: DataFrame) -> list[tuple[int, int]]:
    """Number of pairs of each chunk that has any, of ``split_once``."""
    return sorted((r["chunk"], r["n"]) for r in lists.groupBy("chunk").agg(F.sum("pairs").alias("n")).collect())  # a row a chunk


# Numbers of which most are small travel in one byte each, the others in eight before them.


def packed_small(x: np.ndarray) -> bytes:
    large = np.flatnonzero((x < -127) | (x > 127))
    one = x.astype(np.int8)
    one[large] = -128
    return np.int64(len(large)).tobytes() + x[large].astype(np.int64).tobytes() + one.tobytes()


def unpacked_small(blob) -> np.ndarray:
    n = int(np.frombuffer(blob, np.int64, 1)[0])
    out = np.frombuffer(blob, np.int8, offset=8 * n + 8).astype(np.int64)
    if n:
        out[out == -128] = np.frombuffer(blob, np.int64, n, 8)
    return out


def joined_small(column: pa.ChunkedArray) -> np.ndarray:
    return np.concatenate([unpacked_small(x.as_buffer()) for x in column])


RUNS = "key int, begin bigint, docs binary, counts binary, fps binary"


def released() -> None:
    """Memory of what is done goes back to the system, since Python workers outlive their tasks."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:  # only in the GNU C library
        trim(0)


def words_of(sentences: pa.Array, stop: tuple[str, ...] = ()) -> tuple[pa.Array, np.ndarray, np.ndarray]:
    """Distinct words, the words as numbers in them without those of ``stop``, and how many each sentence has."""
    inner = pc.list_flatten(sentences)
    length = pc.list_value_length(inner).to_numpy(zero_copy_only=False).astype(np.int64)
    coded = pc.list_flatten(inner).dictionary_encode()
    coded = coded.combine_chunks() if isinstance(coded, pa.ChunkedArray) else coded
    words, code = coded.dictionary, coded.indices.to_numpy()
    if stop and len(code):
        good = ~pc.is_in(words, value_set=pa.array(stop, words.type)).to_numpy(zero_copy_only=False)[code]
        length = np.bincount(np.repeat(np.arange(len(length)), length)[good], minlength=len(length))
        code = code[good]
    return words, code, length


def runs(spec: SketchSpec | None, slices: int, size: int, stop: tuple[str, ...] = (), known=None):
    """Kernel from (doc_id, chunk, sentences or lines) to rows of a run and key = chunk * slices + slice. Without a spec slices
    are of ``pair_names``, each sent once, for additive methods of fingerprints, each sent once with its count; slices of
    additive grids of rows are blocks of columns of the first row. With ``known``
    (``sent_words``) numbers of pairs of its words stand for the fingerprints."""

    def made(batches: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(batches)
        doc = table.column("doc_id").to_numpy()
        if (doc[1:] < doc[:-1]).any():
            table = table.take(pa.array(np.argsort(doc, kind="stable")))
            doc = table.column("doc_id").to_numpy()
        chunk = table.column("chunk").to_numpy()
        sentences = table.column("sentences").combine_chunks()
        dictionary, code, length = words_of(sentences, stop)
        if not len(code):
            return
        # Words numbered in the order of their bytes, so the smaller number is the smaller word.
        by_bytes = pc.sort_indices(dictionary.cast(pa.binary())).to_numpy()
        rank = np.empty(len(by_bytes), np.int64)
        rank[by_bytes] = np.arange(len(by_bytes))
        word = rank[code]
        sentence = np.repeat(np.arange(len(length)), length)
        chunks, own = np.unique(chunk, return_inverse=True)
        counted = spec is None or spec.additive
        alone = counted and len(chunks) == 1
        if alone:  # only how often each pair is there matters
            parts = []
            for o in range(1, size):
                near = np.flatnonzero(sentence[:-o] == sentence[o:])
                a, b = word[near], word[near + o]
                parts.append(np.minimum(a, b) * len(rank) + np.maximum(a, b))
            keys = np.concatenate(parts)
            del parts
            keys.sort()
            first = np.flatnonzero(np.diff(keys, prepend=-1))
            unique, times = keys[first], np.diff(np.append(first, len(keys)))
        else:
            of_doc = np.repeat(np.arange(len(doc)), pc.list_value_length(sentences).to_numpy(zero_copy_only=False))
            keys = np.full((len(word), size - 1), -1, np.int64)
            for o in range(1, size):
                a, b = word[:-o], word[o:]
                keys[: len(a), o - 1] = np.where(sentence[:-o] == sentence[o:], np.minimum(a, b) * len(rank) + np.maximum(a, b), -1)
            at = np.repeat(of_doc[sentence], (keys >= 0).sum(axis=1))  # the document of each pair
            keys = keys.reshape(-1)
            unique, inverse = numbered(keys[keys >= 0])
        if not len(unique):
            return
        words, low, high = dictionary.take(pa.array(by_bytes)), unique // len(rank), unique % len(rank)
        fp = pair_names(words, low, high) if spec is None else pair_fingerprints(words, low, high)
        if counted and spec is not None and spec.family == "row":
            slot = column_block(fp, spec, 0, slices) if slices > 1 else np.zeros(len(fp), np.int64)
        else:
            slot = (fp if counted else shard_numbers(fp, spec)) % slices
        if known is not None:
            whole = known.value[0].cast(words.type)
            # The smaller side is hashed; the words of a run that are not known are stop words.
            local = pc.index_in(whole, value_set=words)
            there = np.flatnonzero(local.is_valid())
            ids = np.zeros(len(words), np.int64)
            ids[local.take(pa.array(there)).to_numpy()] = there
            fp = ids[low] * len(whole) + ids[high]
        if len(chunks) * slices > 1 << 16:
            raise ValueError("too many slices")
        if counted:  # distinct pairs of each chunk
            if alone:
                number, n = slot.astype(np.uint16), times
                order = np.argsort(number, kind="stable")
                fps = fp[order]
            else:
                both, n = np.unique(own[at] * len(unique) + inverse, return_counts=True)
                of_chunk, inverse = both // len(unique), both % len(unique)
                number = (of_chunk * slices + slot[inverse]).astype(np.uint16)
                order = np.argsort(number, kind="stable")
                fps = fp[inverse[order]]
            number, n = number[order], n[order].astype(np.int64)
            cuts = [0, *(np.flatnonzero(np.diff(number)) + 1).tolist(), len(number)]
            yield of_rows([(int(chunks[number[a] // slices]) * slices + int(number[a]) % slices, 0, b"", b"" if spec is None else packed_small(n[a:b]), fps[a:b].tobytes()) for a, b in zip(cuts, cuts[1:])])
            return
        number = (own[at] * slices + slot[inverse]).astype(np.uint16)
        order = np.argsort(number, kind="stable")
        number, fps, at = number[order], fp[inverse[order]], at[order]
        cuts = [0, *(np.flatnonzero(np.diff(number)) + 1).tolist(), len(number)]
        rows = []
        for a, b in zip(cuts, cuts[1:]):
            k = int(number[a])
            key = int(chunks[k // slices]) * slices + k % slices
            edges = np.concatenate([[0], np.flatnonzero(np.diff(at[a:b])) + 1])
            rows.append((key, int(doc[at[a]]), doc[at[a + edges]].astype(np.int64).tobytes(), np.diff(np.append(edges, b - a)).astype(np.int32).tobytes(), fps[a:b].tobytes()))
        yield of_rows(rows)

    def of_rows(rows: list[tuple]) -> pa.RecordBatch:
        columns = [pa.array(c, t) for c, t in zip(zip(*rows), (pa.int32(), pa.int64(), pa.binary(), pa.binary(), pa.binary()))]
        return pa.RecordBatch.from_arrays(columns, ["key", "begin", "docs", "counts", "fps"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0
        for batch in batches:
            if "lines" in batch.schema.names:
                columns = [batch.column("doc_id"), batch.column("chunk"), from_lines(batch.column("lines"))]
                batch = pa.RecordBatch.from_arrays(columns, ["doc_id", "chunk", "sentences"])
            # Pairs up to each document, at most.
            words = pc.list_value_length(pc.list_flatten(batch.column("sentences"))).to_numpy(zero_copy_only=False)
            edges = np.cumsum(pc.list_value_length(batch.column("sentences")).to_numpy(zero_copy_only=False))
            upto = np.append(0, np.cumsum(words))[edges] * (size - 1)
            begin, done = 0, 0
            while begin < batch.num_rows:
                end = min(batch.num_rows, int(np.searchsorted(upto, done + RUN - n)) + 1)
                held.append(batch.slice(begin, end - begin))
                n += int(upto[end - 1]) - done
                begin, done = end, int(upto[end - 1])
                if n >= RUN:
                    yield from made(held)
                    held, n = [], 0
                    released()
        if held:
            yield from made(held)
        released()

    return run


def in_order(table: pa.Table) -> np.ndarray:
    """The fingerprints of a slice's runs in the order of their documents."""
    table = table.sort_by("begin")
    join = lambda name, kind: np.concatenate([np.frombuffer(x.as_buffer(), kind) for x in table.column(name)])
    docs, counts, fps = join("docs", np.int64), join("counts", np.int32).astype(np.int64), join("fps", np.int64)
    if (docs[1:] >= docs[:-1]).all():
        return fps
    order = np.argsort(docs, kind="stable")
    begin, n = (np.cumsum(counts) - counts)[order], counts[order]
    return fps[np.repeat(begin - (np.cumsum(n) - n), n) + np.arange(len(fps))]


def folded(fps: np.ndarray, spec: SketchSpec, known=None) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray | None]:
    """A slice's distinct items, their counts, their sign-restored cells after the fold, and the sums of their rows."""
    unique, inverse = numbered(fps)
    fp = unique if known is None else numbered_fingerprints(unique, known.value[0])
    at = cells(fp, spec)
    shards, own = numbered(shard_numbers(fp, spec))
    # Shards go by falling numbers of updates.
    n = np.bincount(inverse, minlength=len(unique))
    rank = np.empty(len(shards), np.int64)
    rank[np.argsort(-np.bincount(own, n, len(shards)), kind="stable")] = np.arange(len(shards))
    own = rank[own].astype(np.uint16 if len(shards) <= 1 << 16 else np.int64)
    values = stepped(own, inverse, at, spec, len(shards))
    seen = values[own[:, None], np.abs(at) - 1].astype(np.int64) * np.sign(at)
    sums = values.reshape(len(shards), spec.d, -1).sum(axis=2, dtype=np.int64)[own] if spec.query == "denoised" or spec.family == "row" else None
    return unique, n, seen, sums


def middle(rows: np.ndarray) -> np.ndarray:
    """Medians of the columns of an odd number of rows."""
    if len(rows) != 3:
        return np.sort(rows, axis=0)[len(rows) // 2]
    a, b, c = rows
    return np.maximum(np.minimum(a, b), np.minimum(np.maximum(a, b), c))


def medians(rows: np.ndarray) -> np.ndarray:
    return middle(rows).astype(np.float64) if len(rows) % 2 else np.median(rows, axis=0)


def stepped(own: np.ndarray, inverse: np.ndarray, at: np.ndarray, spec: SketchSpec, shards: int) -> np.ndarray:
    """Grids of a slice's shards after one update for each of ``inverse``, which are numbers of items; items have their
    shards ``own``, numbered by falling numbers of updates, and cells ``at``. As ``Lockstep`` folds them, with each step's
    updates side by side and counters of 32 bits, which hold more than a slice has updates."""
    if len(inverse) >= 1 << 31:
        raise ValueError("too many updates in a slice")
    size = counters(spec)
    values = np.zeros((shards, size), np.int32)
    flat = values.reshape(-1)
    place = np.ascontiguousarray((own.astype(np.int64)[:, None] * size + np.abs(at) - 1).T)
    sign = np.ascontiguousarray(np.sign(at).T.astype(np.int32)) if spec.signed else None
    s = own[inverse]
    in_shards = inverse[np.argsort(s, kind="stable")]
    length = np.bincount(s, minlength=shards)
    begin = np.cumsum(length) - length
    # Step t takes the update t of each shard that has one: a prefix of the shards.
    width = shards - np.searchsorted(length[::-1], np.arange(int(length[0])), side="right")
    edge = np.append(0, np.cumsum(width))
    updates = np.empty(len(inverse), np.int32)
    updates[edge[np.arange(len(inverse)) - np.repeat(begin, length)] + np.repeat(np.arange(shards), length)] = in_shards
    steps = int(np.searchsorted(-width, -SIDE, side="right"))
    decays, bounded = spec.update.startswith("decay"), spec.signed_rule == "bounded"
    t = 0
    while t < steps:
        upto = min(steps, max(t + 1, int(np.searchsorted(edge, edge[t] + CACHED, side="right")) - 1))
        block = updates[edge[t] : edge[upto]]
        # Rows of a step one behind the other: places of one dimension are read and written faster.
        beside = np.arange(len(block)) + np.repeat(edge[t:upto] - edge[t], width[t:upto]) * (spec.d - 1)
        beside = beside + np.repeat(width[t:upto], width[t:upto]) * np.arange(spec.d)[:, None]
        places = np.empty(block.size * spec.d, np.int64)
        places[beside] = place[:, block]
        if sign is not None:
            signs = np.empty(len(places), np.int32)
            signs[beside] = sign[:, block]
        for a, b in zip((edge[t:upto] - edge[t]).tolist(), (edge[t + 1 : upto + 1] - edge[t]).tolist()):
            p = places[a * spec.d : b * spec.d]
            seen = flat.take(p, mode="clip").reshape(spec.d, -1)  # all are within; this skips a check
            if sign is None:
                flat[p] = np.maximum(seen, reduce(np.minimum, seen) + 1).reshape(-1)
            else:
                own_signs = signs[a * spec.d : b * spec.d].reshape(spec.d, -1)
                seen *= own_signs
                level = middle(seen) + 1
                to = np.minimum(level, seen + 1) if bounded else level
                flat[p] = (np.where(seen < level, to, seen) * own_signs).reshape(-1)
            t += 1
            if decays and not t % spec.window:
                grids = values[: b - a]
                grids -= (grids > 0) & (grids <= int(threshold(spec, np.array(t // spec.window))))
    for i in range(int(np.searchsorted(-length, -steps, side="left"))):
        grid = Grid(spec, values[i].tolist(), steps, steps // spec.window if decays else 0)
        rest = in_shards[begin[i] + steps : begin[i] + length[i]]
        first = np.arange(len(rest)) if decays else np.flatnonzero(np.diff(rest, prepend=-1))  # equal neighbours are one update
        for cell, c in zip(at[rest[first]].tolist(), np.diff(np.append(first, len(rest))).tolist()):
            grid.update(cell, c)
        values[i] = grid.values
    return values


BUCKETS = "method string, chunk int, true_n bigint, n_items bigint, abs_e double, over_e double, under_e double"


def bucket_rows(chunk: int, n: np.ndarray, found: list[tuple[str, np.ndarray]]) -> pa.Table:
    """Sums of relative errors of the items of each true count."""
    if n.max(initial=0) < 4 * len(n):
        sizes = np.bincount(n)
        values = np.flatnonzero(sizes)
        own = (np.cumsum(sizes > 0) - 1)[n]
    else:
        values, own = numbered(n)
    out = []
    for method, est in found:
        e = (est - n) / n
        sums = [np.bincount(own, w, len(values)) for w in (np.abs(e), np.maximum(e, 0), np.minimum(e, 0))]
        out.append(pa.table([pa.array([method] * len(values)), pa.array(np.full(len(values), chunk, np.int32)), pa.array(values, pa.int64()), pa.array(np.bincount(own, minlength=len(values)), pa.int64()), *(pa.array(x) for x in sums)], ["method", "chunk", "true_n", "n_items", "abs_e", "over_e", "under_e"]))
    return pa.concat_tables(out)


def measured(specs: list[SketchSpec], slices: int):
    """Kernel of a slice: methods that share one order-dependent grid, folded once."""

    def work(key: tuple, table: pa.Table) -> pa.Table:
        _, n, seen, sums = folded(in_order(table), specs[0])
        return bucket_rows(key[0].as_py() // slices, n, [(s.method, answers(seen, sums, s)) for s in specs])

    return work


# Additive grids: a slice asks blocks of the grid for its items' cells, and adds their counts in the same message. Rows of
# a grid have slices that are blocks of columns of the first row, so a slice has whole columns there and asks for the others.

ASKED = "dest bigint, origin bigint, a binary, b binary"
PART = 1 << 16  # places that two bytes tell apart; blocks are whole parts


def joined(column: pa.ChunkedArray) -> np.ndarray:
    """Blobs of 64-bit numbers as one array."""
    return np.concatenate([np.frombuffer(x.as_buffer(), np.int64) for x in column])


def messages(rows: list[tuple]) -> pa.Table:
    return pa.table([pa.array(c, t) for c, t in zip(zip(*rows), (pa.int64(), pa.int64(), pa.binary(), pa.binary()))], ["dest", "origin", "a", "b"])


def packed_places(place: np.ndarray) -> bytes:
    """Places of a block whose parts rise: how many each part has, and two bytes a place."""
    return np.bincount(place // PART, minlength=-(-BLOCK // PART)).tobytes() + (place % PART).astype(np.uint16).tobytes()


def unpacked_places(blob) -> np.ndarray:
    n = np.frombuffer(blob, np.int64, -(-BLOCK // PART))
    return np.frombuffer(blob, np.uint16, offset=n.nbytes).astype(np.int32) + np.repeat(np.arange(len(n), dtype=np.int32) * PART, n)


def part_kind(spec: SketchSpec):
    parts = -(-counters(spec) // PART)
    return np.uint8 if parts <= 1 << 8 else np.uint16 if parts <= 1 << 16 else np.int64


def asking(spec: SketchSpec, slices: int):
    """Kernel of a slice: what it knows of its items to itself, cells and what is added to them to the blocks."""
    blocks, rows = -(-counters(spec) // BLOCK), spec.family == "row"
    per = -(-spec.width // slices)

    def work(key: tuple, table: pa.Table) -> pa.Table:
        released()  # the last slice's
        slice_key = key[0].as_py()
        fp, number = numbered(joined(table.column("fps")))
        n = np.bincount(number, joined_small(table.column("counts")), len(fp)).astype(np.int64)
        del number
        signed = (lambda k: n * sign_in(fp, spec, k)) if spec.signed else (lambda k: n)
        seen = b""
        if rows:
            at, add = place_in(fp, spec, 0) - slice_key % slices * per, signed(0)
            own = np.bincount(at, add, per).astype(np.int64)[at]
            seen = packed_small(np.where(add < 0, -own, own))
        asked = [place_in(fp, spec, k) + (k * spec.width if rows else 0) for k in range(int(rows), spec.d)]
        adds = [signed(k) for k in range(int(rows), spec.d)]
        if spec.family == "flat" and spec.dedupe_cells:  # an item counts once in a cell
            for k in range(1, spec.d):
                adds[k] = np.where(reduce(np.logical_or, [asked[k] == x for x in asked[:k]]), 0, n)
        place, add = (np.concatenate([*x, fp[:0]]) for x in (asked, adds))
        part = (place // PART).astype(part_kind(spec))
        order = np.argsort(part, kind="stable")
        place, add = place[order], add[order]
        block = place // BLOCK
        cuts = [0, *(np.flatnonzero(np.diff(block)) + 1).tolist(), len(block)]
        out = [(-1 - (slice_key // slices * blocks + int(block[a])), slice_key, packed_places(place[a:b] % BLOCK), packed_small(add[a:b])) for a, b in zip(cuts, cuts[1:]) if a < b]
        return messages([(slice_key, -2, packed_small(n), seen), (slice_key, -1, part.tobytes(), b""), *out])

    return work


def answering(spec: SketchSpec):
    """Kernel of a block: sums of what was added, in the order of each slice's cells and with their signs. A slice's own rows
    pass."""
    blocks = -(-counters(spec) // BLOCK)

    def work(key: tuple, table: pa.Table) -> pa.Table:
        dest = key[0].as_py()
        if dest >= 0:
            return table
        places = [unpacked_places(x.as_buffer()) for x in table.column("a")]
        added = [unpacked_small(x.as_buffer()) for x in table.column("b")]
        values = np.bincount(np.concatenate(places), np.concatenate(added), BLOCK).astype(np.int64)
        return messages([(o, (-1 - dest) % blocks, packed_small(np.where(add < 0, -values[x], values[x])), b"") for o, x, add in zip(table.column("origin").to_pylist(), places, added)])

    return work


def answered_errors(specs: list[SketchSpec], slices: int, totals: dict[int, int]):
    """Kernel of a slice with the blocks' answers."""
    spec = specs[0]

    def work(key: tuple, table: pa.Table) -> pa.Table:
        released()  # the last slice's
        chunk = key[0].as_py() // slices
        table = table.sort_by("origin")
        n, own = unpacked_small(table.column("a")[0].as_buffer()), table.column("b")[0].as_buffer()
        order = np.argsort(np.frombuffer(table.column("a")[1].as_buffer(), part_kind(spec)), kind="stable")
        seen = np.empty((spec.d, len(n)), np.int64)
        asked = seen.reshape(-1)
        if spec.family == "row":
            seen[0] = unpacked_small(own)
            asked = asked[len(n) :]
        if len(order):
            asked[order] = joined_small(table.column("a").slice(2))
        # Every row of an unsigned grid holds the whole chunk.
        return bucket_rows(chunk, n, [(s.method, answers(seen.T, totals[chunk], s)) for s in specs])

    return work


def distinct(table: pa.Table) -> pa.Table:
    """Number of distinct pairs of a slice."""
    names = np.sort(joined(table.column("fps")))
    return pa.table({"n": pa.array([int((names[1:] != names[:-1]).sum()) + (len(names) > 0)], pa.int64())})


@contextmanager
def shuffles_dropped(spark: SparkSession) -> Iterator[None]:
    """Shuffle files of each query go when it ends, not when the driver collects its garbage."""
    name, value = "spark.sql.classic.shuffleDependency.fileCleanup.enabled", "true"
    before = spark.conf.get(name)
    spark.conf.set(name, value)
    try:
        yield
    finally:
        spark.conf.set(name, before)


def passes(totals: list[tuple[int, int]], most: int) -> list[list[int]]:
    """Chunks that go together: as many as have ``most`` pairs, one at least."""
    out, n = [], most + 1
    for chunk, pairs in totals:
        if n + pairs > most:
            out.append([])
            n = 0
        out[-1].append(chunk)
        n += pairs
    return out


def slices_of(totals: list[tuple[int, int]]) -> int:
    return max(1, -(-max(n for _, n in totals) // SLICE))


def dealt(lists: DataFrame, chunks: list[int], spec: SketchSpec | None, slices: int, size: int, work, schema: str, stop: tuple[str, ...] = ()) -> DataFrame:
    """``work`` on each slice of the given chunks."""
    own = lists.where(F.col("chunk").isin(chunks))
    return own.mapInArrow(runs(spec, slices, size, stop), RUNS).groupBy("key").applyInArrow(work, schema)


def pair_types(lists: DataFrame, totals: list[tuple[int, int]], size: int, stop: tuple[str, ...] = ()) -> int:
    """Number of distinct pairs, summed over chunks."""
    slices, n = slices_of(totals), 0
    with shuffles_dropped(lists.sparkSession):
        for chunks in passes(totals, PASS):
            n += dealt(lists, chunks, None, slices, size, distinct, "n bigint", stop).agg(F.sum("n")).first()[0] or 0
    return n


def pair_errors(lists: DataFrame, totals: list[tuple[int, int]], specs: list[SketchSpec], size: int) -> DataFrame:
    """Sums of relative errors by method, chunk and true count, of methods that share one grid."""
    spec, slices, out = specs[0], slices_of(totals), None
    if not spec.additive:
        slices = min(slices, spec.parts if spec.layout == "sharded" else 1)
    with shuffles_dropped(lists.sparkSession):
        for chunks in passes(totals, PASS // 2 if spec.additive else PASS):  # additive ones have three exchanges
            if spec.additive:
                asked = dealt(lists, chunks, spec, slices, size, asking(spec, slices), ASKED)
                one = asked.groupBy("dest").applyInArrow(answering(spec), ASKED).groupBy("dest").applyInArrow(answered_errors(specs, slices, dict(totals)), BUCKETS)
            else:
                one = dealt(lists, chunks, spec, slices, size, measured(specs, slices), BUCKETS)
            one = written(one, "bucket-errors")
            out = one if out is None else out.unionByName(one)
    return out


# Few probes of an additive grid: each task keeps sums of the counters asked for, whatever the size of the grid.

SUMS = "key int, places binary, sums binary"


def asked_sums(spec: SketchSpec, size: int, stop: tuple[str, ...], sent):
    """Kernel from (doc_id, chunk, sentences) to a task's sums of the asked counters, in blocks of them."""
    pairs = runs(spec, 1, size, stop)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        asked = sent.value
        # A bit for the last digits of each asked counter; what passes is looked for among them.
        digits = (1 << (8 * len(asked)).bit_length()) - 1
        flags = np.zeros(digits + 1, bool)
        flags[asked & digits] = True
        bits = np.packbits(flags, bitorder="little")
        del flags
        sums = np.zeros(len(asked), np.int64)
        for batch in pairs(batches):
            fp, n = joined(batch.column("fps")), joined_small(batch.column("counts"))
            for k in range(spec.d):
                at = form(fp, spec.seed, "row", k) % spec.width + k * spec.width
                low = at & digits
                may = np.flatnonzero((bits[low >> 3] >> (low & 7).astype(np.uint8)) & 1)
                place = np.searchsorted(asked, at[may])
                place[place == len(asked)] = 0
                good = asked[place] == at[may]
                np.add.at(sums, place[good], n[may[good]])
        some = np.flatnonzero(sums)
        cuts = [0, *(np.flatnonzero(np.diff(some // BLOCK)) + 1).tolist(), len(some)]
        rows = [(int(some[a]) // BLOCK, (some[a:b] % BLOCK).astype(np.int32).tobytes(), sums[some[a:b]].tobytes()) for a, b in zip(cuts, cuts[1:]) if a < b]
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), (pa.int32(), pa.binary(), pa.binary()))], ["key", "places", "sums"])
        released()

    return run


def summed(spec: SketchSpec, sent):
    """Kernel of a block of asked counters: those that are not zero, as cells of a sketch."""

    def work(key: tuple, table: pa.Table) -> pa.Table:
        places = np.concatenate([np.frombuffer(x.as_buffer(), np.int32) for x in table.column("places")])
        values = np.bincount(places, joined(table.column("sums"))).astype(np.int64)
        some = np.flatnonzero(values)
        cell = sent.value[key[0].as_py() * BLOCK + some]
        columns = [np.zeros(len(cell), np.int32), (cell // spec.width).astype(np.int32), cell % spec.width, values[some]]
        return pa.table([pa.array(c) for c in columns], ["shard", "row", "col", "val"])

    return work


def probed_cells(lists: DataFrame, spec: SketchSpec, words: pa.Array, low: np.ndarray, high: np.ndarray, size: int, stop: tuple[str, ...] = ()) -> DataFrame:
    """The cells of one chunk's ``row_min`` grid that answer the pairs ``words[low]``, ``words[high]``."""
    spark, out, per = lists.sparkSession, [], max(1, PROBED // spec.d)
    with shuffles_dropped(spark):
        for begin in range(0, len(low), per):
            asked = np.unique(cells(pair_fingerprints(words, low[begin : begin + per], high[begin : begin + per]), spec)) - 1
            sent = spark.sparkContext.broadcast(asked)
            out.append(written(lists.mapInArrow(asked_sums(spec, size, stop, sent), SUMS).groupBy("key").applyInArrow(summed(spec, sent), CELLS), "probed-cells"))
    if not out:
        return spark.createDataFrame([], CELLS)
    return out[0] if len(out) == 1 else reduce(DataFrame.unionByName, out).distinct()


# Rankings: words by number, and of each slice the pairs that may be among the best.


def word_margins(lists: DataFrame, size: int, stop: tuple[str, ...] = ()) -> DataFrame:
    """word, n (its tokens), m (pair tokens that hold it, on either side) of nested token lists."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            words, code, length = words_of(batch.column("sentences"), stop)
            place = np.arange(len(code)) - np.repeat(np.cumsum(length) - length, length)
            near = np.minimum(place, size - 1) + np.minimum(np.repeat(length, length) - 1 - place, size - 1)
            n, m = np.bincount(code, minlength=len(words)), np.bincount(code, near, len(words)).astype(np.int64)
            own = np.flatnonzero(n)
            yield pa.RecordBatch.from_arrays([words.take(pa.array(own)), pa.array(n[own], pa.int64()), pa.array(m[own])], ["word", "n", "m"])
            released()

    each = lists.select("sentences").mapInArrow(run, "word string, n bigint, m bigint")
    return written(each.groupBy("word").agg(F.sum("n").alias("n"), F.sum("m").alias("m")), "word-margins")


def sent_words(words: DataFrame, margin: str, most: int):
    """The words in the order of their bytes and their margins, at every task; None if they have more than ``most`` bytes."""
    if (words.agg(F.sum(F.octet_length("word") + 16)).first()[0] or 0) > most:
        return None
    table = words.select("word", margin).toArrow()  # size checked above
    order = pc.sort_indices(table.column("word").combine_chunks().cast(pa.binary()))
    return words.sparkSession.sparkContext.broadcast((table.column("word").combine_chunks().take(order), table.column(margin).to_numpy()[order.to_numpy()]))


def numbered_fingerprints(pairs: np.ndarray, words: pa.Array) -> np.ndarray:
    """Fingerprints of numbered pairs of ``words``."""
    low, high = pairs // len(words), pairs % len(words)
    there = np.zeros(len(words), bool)
    there[low] = there[high] = True
    place = np.cumsum(there) - 1
    return pair_fingerprints(words.take(pa.array(np.flatnonzero(there))), place[low], place[high])


def association(kind: str, n_xy: np.ndarray, n_x: np.ndarray, n_y: np.ndarray, n: int) -> np.ndarray:
    """``functions.association``'s scores, near enough to tell which pairs may be among the best; NaN or -inf: none."""
    n_xy, x, y, n = (np.asarray(v, np.float64) for v in (n_xy, n_x, n_y, n))
    with np.errstate(divide="ignore", invalid="ignore"):
        if kind == "pmi":
            return np.where(n_xy > 0, np.log(n_xy * n / (x * y)), -np.inf)
        both = np.maximum(0.0, np.minimum(n_xy, np.minimum(x, y)))
        four = [(both, x * y), (x - both, x * (n - y)), (y - both, (n - x) * y), (n - x - y + both, (n - x) * (n - y))]
        return 2 * sum(np.where(seen > 0, seen * np.log(seen * n / expected), 0.0) for seen, expected in four)


def leading(score: np.ndarray, inputs: tuple[np.ndarray, ...], most: int) -> np.ndarray:
    """Places of all that may be among the ``most`` best, whatever the last digits of their scores. Places go by falling
    rank of equals; of those with the same inputs, whose scores are equal, the first ``most`` are enough."""
    good = score[~np.isnan(score)]
    if len(good) <= most:
        return np.arange(len(score))
    least = np.partition(good, len(good) - most)[len(good) - most]
    own = np.flatnonzero(np.isnan(score) | (score >= least - max(1e-3, 1e-9 * abs(least))))
    by = [v[own] for v in inputs]
    order = np.lexsort((own, *by))
    new = np.append(True, np.any([np.diff(v[order]) != 0 for v in by], axis=0))
    first = np.maximum.accumulate(np.where(new, np.arange(len(own)), 0))
    return own[order[np.arange(len(own)) - first < most]]


BEST = "w1 string, w2 string, n_xy bigint, est double, n_x bigint, n_y bigint, n bigint"


def best(kind: str, most: int, known, total: int):
    """Rows of the pairs that may be among the ``most`` best by their counts or by their estimates."""

    def rows(pairs: np.ndarray, n: np.ndarray, est: np.ndarray) -> pa.Table:
        order = np.argsort(pairs)  # as their items go
        pairs, n, est = pairs[order], n[order], est[order]
        words, margin = known.value
        low, high = pairs // len(words), pairs % len(words)
        x, y = margin[low], margin[high]
        own = np.unique(np.concatenate([leading(association(kind, v, x, y, total), (v, x, y), most) for v in (n, est)]))
        columns = [words.take(pa.array(low[own])), words.take(pa.array(high[own])), n[own].astype(np.int64), est[own].astype(np.float64), x[own], y[own], np.full(len(own), total)]
        return pa.table([pa.array(c) if isinstance(c, np.ndarray) else c for c in columns], ["w1", "w2", "n_xy", "est", "n_x", "n_y", "n"])

    return rows


def folded_best(spec: SketchSpec, known, rows):
    """Kernel of a slice: ``rows`` of its pairs."""

    def work(key: tuple, table: pa.Table) -> pa.Table:
        released()  # the last slice's
        pairs, n, seen, sums = folded(in_order(table), spec, known)
        return rows(pairs, n, answers(seen, sums, spec))

    return work


# Additive grids asked by their least cell: items meet in blocks of columns of one row of the grid after the other.

MET = "key int, pairs binary, n binary, least binary"


def planes(x: np.ndarray) -> bytes:
    """64-bit numbers, lowest bytes first, so that the zeros of small ones are runs."""
    return np.ascontiguousarray(x.astype(np.int64).view(np.uint8).reshape(-1, 8).T).tobytes()


def unplaned(column: pa.ChunkedArray) -> np.ndarray:
    parts = [np.frombuffer(x.as_buffer(), np.uint8).reshape(8, -1).T for x in column]
    return np.ascontiguousarray(np.concatenate(parts)).view(np.int64).reshape(-1)


def column_block(fp: np.ndarray, spec: SketchSpec, k: int, slices: int) -> np.ndarray:
    return place_in(fp, spec, k) // -(-spec.width // slices)


def least_so_far(spec: SketchSpec, k: int, slices: int, known, rows):
    """Kernel of a block of row ``k``: its items' least cells of the rows up to this one, sent on to the next row's blocks,
    or ``rows`` of its pairs after the last."""
    per = -(-spec.width // slices)

    def work(key: tuple, table: pa.Table) -> pa.Table:
        released()  # the last block's
        if k:
            pairs, n, least = (unplaned(table.column(c)) for c in ("pairs", "n", "least"))
        else:
            pairs, number = numbered(joined(table.column("fps")))
            n = np.bincount(number, joined_small(table.column("counts")), len(pairs)).astype(np.int64)
        fp = numbered_fingerprints(pairs, known.value[0])
        at = form(fp, spec.seed, "row", k) % spec.width % per
        own = np.bincount(at, n, per).astype(np.int64)[at]
        least = np.minimum(least, own) if k else own
        if k == spec.d - 1:
            return rows(pairs, n, least)
        block = column_block(fp, spec, k + 1, slices)
        order = np.argsort(block.astype(np.uint16), kind="stable")  # of at most 1 << 16 slices
        block, pairs, n, least = (x[order] for x in (block, pairs, n, least))
        cuts = [0, *(np.flatnonzero(np.diff(block)) + 1).tolist(), len(block)]
        out = [(int(block[a]), *(planes(x[a:b]) for x in (pairs, n, least))) for a, b in zip(cuts, cuts[1:])]
        return pa.table([pa.array(c, t) for c, t in zip(zip(*out), (pa.int32(), pa.binary(), pa.binary(), pa.binary()))], ["key", "pairs", "n", "least"])

    return work


def best_pairs(lists: DataFrame, spec: SketchSpec, kind: str, most: int, pairs: int, known, total: int, size: int, stop: tuple[str, ...] = ()) -> DataFrame:
    """Pairs (w1, w2) of one chunk with count, estimate and margins: all that may be among the ``most`` best by either."""
    rows, slices = best(kind, most, known, total), slices_of([(0, pairs)])
    if not spec.additive:
        slices = min(slices, spec.parts if spec.layout == "sharded" else 1)
    with shuffles_dropped(lists.sparkSession):
        met = lists.mapInArrow(runs(spec, slices, size, stop, known), RUNS)
        if not spec.additive:
            return written(met.groupBy("key").applyInArrow(folded_best(spec, known, rows), BEST), "best-pairs")
        for k in range(spec.d):
            met = met.groupBy("key").applyInArrow(least_so_far(spec, k, slices, known, rows), BEST if k == spec.d - 1 else MET)
            if k == 0:  # the runs' shuffle files go
                met = written(met, "first-row")
        return written(met, "best-pairs")
