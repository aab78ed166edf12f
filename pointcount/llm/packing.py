"""Packing of tokenised documents into training sequences by multiway differencing (operator 1).

Documents become token ids closed by an end id. Whole windows are cut off first; the tails that are left stay whole and
are gathered into groups of ``group`` windows' worth, ``slack`` tokens short of full each. Inside a group, Karmarkar-Karp
multiway differencing merges partial partitions whose imbalances oppose each other, which gives near-equal windows. What
a window holds beyond its capacity is cut off its longest tail and goes to the windows with room, in pieces of ``least``
tokens or more; if that cannot be, or windows may not be cut (``cut=False``), the group gets one more window and is
differenced anew. Each partition packs what it reads, so nothing is shuffled, at the cost of at most one part-filled group
a partition. A retried task reads the same rows in the same order and gives the same sequences.

Defined results: null or empty text: the end id alone; null doc_id: kept as null; repeated rows: packed each.
"""

from __future__ import annotations

import base64
import heapq
import json
import os
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import _BLOCK, id_text, slices, tidy, utf8
from .tokens import SAFE_SPACE, byte_alphabet, vocabulary_path
from .wordtable import ONLY_SPACES, Block, Pool, Rows, blocks

PIECES = "doc_id long, start long, length long, ids binary, doc_tokens long, sequence_id long, offset long"
#: Bytes of ids that are given out at once.
IDS_AT_ONCE = 8 << 20


def difference(lengths: list[int], k: int) -> tuple[np.ndarray, list[list[int]]]:
    """Karmarkar-Karp over ``k`` windows: sums, and the item numbers of each window."""
    n = len(lengths)
    left, right = [], []  # inner nodes of the trees of items; item i is node i + 1, 0 is empty
    node = n + 1
    heap = []
    for i, x in enumerate(lengths):
        sums, trees = np.zeros(k, np.int64), np.zeros(k, np.int64)
        sums[0], trees[0] = x, i + 1
        heap.append((-x, i, sums, trees))
    heapq.heapify(heap)
    turn = n
    while len(heap) > 1:
        _, _, a, ta = heapq.heappop(heap)
        _, _, b, tb = heapq.heappop(heap)
        sums, tb = a + b[::-1], tb[::-1]  # both in falling order: the largest meets the smallest
        both = (ta > 0) & (tb > 0)
        trees = ta + tb
        found = int(both.sum())
        if found:
            left.append(ta[both])
            right.append(tb[both])
            trees[both] = np.arange(node, node + found)
            node += found
        order = np.argsort(-sums, kind="stable")
        sums, trees = sums[order], trees[order]
        turn += 1
        heapq.heappush(heap, (int(sums[-1] - sums[0]), turn, sums, trees))
    _, _, sums, trees = heap[0]
    lefts = np.concatenate(left) if left else np.empty(0, np.int64)
    rights = np.concatenate(right) if right else np.empty(0, np.int64)
    windows = []
    for t in trees.tolist():
        items, todo = [], [t] if t else []
        while todo:
            x = todo.pop()
            if x <= n:
                items.append(x - 1)
            else:
                todo += [int(rights[x - n - 1]), int(lefts[x - n - 1])]
        windows.append(items)
    return sums, windows


def windows_of(lengths: list[int], capacity: int, least: int = 4, cut: bool = True) -> list[list[tuple[int, int, int]]]:
    """Near-equal windows of at most ``capacity``, as pieces (item, from, to); their number rises while the capacity is
    exceeded and cutting does not help."""
    if not lengths:
        return []
    k = -(-sum(lengths) // capacity)
    while True:
        sums, windows = difference(lengths, k)
        whole = [[(i, 0, lengths[i]) for i in w] for w in windows]
        if sums.max() <= capacity or cut and (whole := settled(whole, capacity, least)):
            return [w for w in whole if w]
        k += 1


def settled(windows: list[list[tuple[int, int, int]]], capacity: int, least: int) -> list[list[tuple[int, int, int]]] | None:
    """The windows after what exceeds the capacity has moved to windows with room, or None if it finds no place."""
    size = lambda p: p[2] - p[1]
    loose = []
    for w in windows:
        while (over := sum(map(size, w)) - capacity) > 0:
            w.sort(key=size)
            item, a, b = w.pop()
            n = max(over, least)
            if b - a - n < least:  # a short piece moves whole
                loose.append((item, a, b))
            else:
                w.append((item, a, b - n))
                loose.append((item, b - n, b))
    rooms = sorted((sum(map(size, w)) - capacity, i) for i, w in enumerate(windows))  # the largest room first
    heapq.heapify(rooms)
    loose.sort(key=size, reverse=True)
    while loose:
        item, a, b = loose.pop(0)
        free, i = heapq.heappop(rooms)
        n = min(b - a, -free)
        if n < b - a and b - a - n < least:  # leave a piece that is long enough
            n = b - a - least
        if n < least and n < b - a:
            return None
        windows[i].append((item, a, a + n))
        heapq.heappush(rooms, (free + n, i))
        if n < b - a:
            loose.insert(0, (item, a + n, b))
    return windows


def ranked_twin(path: str):
    """The same vocabulary as ranks, if it lies beside ``path`` and has the very same ids."""
    twin = path.removesuffix(".json") + ".tiktoken"
    if twin == path or not os.path.exists(twin):
        return None
    from pointcount import _tokenizer_assets
    import tiktoken

    with open(twin, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    with open(path, encoding="utf-8") as f:
        spec = json.load(f)
    stands = {b: c for b, c in byte_alphabet().items()}
    special = {t["content"] for t in spec["added_tokens"]}
    own = {k: i for k, i in spec["model"]["vocab"].items() if k not in special}
    if own != {"".join(map(stands.__getitem__, k)): i for k, i in ranks.items()}:
        return None  # another vocabulary of that name
    return tiktoken.Encoding("twin", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


class UnitIds:
    """Ids of texts. Text between single spaces is a unit; units are looked up together in a bounded table.

    Where the vocabulary also lies beside the file as ranks, new units are merged by the library for those, which
    gives the same ids without building offsets; units with special strings go to the file's own library. Texts with
    runs of spaces, or with white space beside a space, are tokenised by units cut where that is safe.
    """

    capacity = 1 << 20

    def __init__(self, path: str) -> None:
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.special = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.ranked = ranked_twin(path)
        self.pool = Pool(self.capacity)
        self.rows = Rows(self.capacity, self._make, self.pool.clear)

    def plain(self, text: str) -> list[int]:
        if self.ranked is not None and not any(map(text.__contains__, self.special)):
            return self.ranked.encode_ordinary(text)
        return self.tokenizer.encode(text, add_special_tokens=False).ids

    def _make(self, words: list[bytes], leads: list[bool]) -> np.ndarray:
        flat: list[int] = []
        lengths = []
        for word, lead in zip(words, leads):
            text = word.decode("utf-8", "replace")
            if (text[0].isspace() and not lead) or text[-1].isspace():
                lengths.append(-1)
                continue
            ids = self.plain(text if lead else " " + text)
            flat += ids
            lengths.append(len(ids))
        return self.pool.add([np.array(flat, np.uint32)], lengths)

    def slow(self, text: bytes) -> np.ndarray:
        if not text:
            return np.empty(0, np.uint32)
        first, *rest = SAFE_SPACE.split(text.decode("utf-8", "replace"))
        return np.array([i for unit in (first, *(" " + x for x in rest)) for i in self.plain(unit)], np.uint32)

    def of(self, texts: list[bytes]) -> list[np.ndarray]:
        out: list[np.ndarray] = []
        for a, b in blocks(texts):
            part = texts[a:b]
            if len(part) == 1 and len(part[0]) >= _BLOCK:
                out.append(self.slow(part[0]))
                continue
            block = Block(part, ONLY_SPACES)
            rows = self.rows.of(block)
            lengths = self.pool.length[rows].astype(np.int64)
            safe = block.single.copy()
            safe[block.text[lengths < 0]] = False
            ids = self.pool.gather(rows)
            ends = np.concatenate([[0], np.cumsum(np.maximum(lengths, 0))])[block.first_word]
            out += [ids[x:y] if ok else self.slow(t) for x, y, ok, t in zip(ends[:-1].tolist(), ends[1:].tolist(), safe.tolist(), part)]
        return out


_IDS: dict[str, UnitIds] = {}


def ids_for(path: str) -> UnitIds:
    if path not in _IDS:
        _IDS[path] = UnitIds(path)
    return _IDS[path]


def sequences(docs: DataFrame, path: str | None = None, capacity: int = 1024, end_id: int = 0, least: int = 4, group: int = 64, slack: int = 4, cut: bool = True) -> DataFrame:
    """One row for each piece: where it lies in its document and in its sequence, and its ids (32 bits each, little end
    first). The pieces of a ``sequence_id`` in the order of ``offset`` are a training sequence."""
    path = path or vocabulary_path()
    end = np.array([end_id], "<u4").tobytes()
    full = group * (capacity - slack)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids = ids_for(path)
        sequence = TaskContext.get().partitionId() << 36
        rows: list[tuple] = []
        waiting: list[tuple] = []  # row, doc_id, start, ids, doc_tokens
        held = row = size = 0

        def close() -> None:
            nonlocal sequence, waiting, held, size
            for window in windows_of([len(x[3]) // 4 for x in waiting], capacity, least, cut):
                offset, parts = 0, []
                for i, a, b in sorted(window):
                    row, doc_id, start, part, total = waiting[i]
                    if parts and parts[-1][0] == row and parts[-1][2] + len(parts[-1][3]) // 4 == start + a:
                        parts[-1][3] += part[4 * a : 4 * b]  # neighbours that met again are one piece
                    else:
                        parts.append([row, doc_id, start + a, part[4 * a : 4 * b], total])
                for _, doc_id, start, part, total in parts:
                    rows.append((doc_id, start, len(part) // 4, part, total, sequence, offset))
                    offset, size = offset + len(part) // 4, size + len(part)
                sequence += 1
            waiting, held = [], 0

        def flush() -> pa.RecordBatch:
            nonlocal rows, size
            columns = list(zip(*rows))
            rows, size = [], 0
            names = ["doc_id", "start", "length", "ids", "doc_tokens", "sequence_id", "offset"]
            return pa.RecordBatch.from_arrays([pa.array(c, pa.binary() if n == "ids" else pa.int64()) for n, c in zip(names, columns)], names)

        for batch in (part for whole_batch in batches for part in slices(whole_batch)):
            texts, doc_ids = utf8(batch), batch.column("doc_id").to_pylist()
            for at in range(len(texts)):
                if at % 512 == 0:
                    encoded = ids.of(texts[at : at + 512])
                doc_id, tokens = doc_ids[at], encoded[at % 512].astype("<u4").tobytes() + end
                total = len(tokens) // 4
                whole = total // capacity * capacity
                for start in range(0, whole, capacity):
                    rows.append((doc_id, start, capacity, tokens[4 * start : 4 * (start + capacity)], total, sequence, 0))
                    sequence, size = sequence + 1, size + 4 * capacity
                    if size >= IDS_AT_ONCE:
                        yield flush()
                row, start = row + 1, whole
                while start < total:  # only a tail on the edge of a group is cut here
                    n = total - start
                    if cut and least <= full - held <= n - least:
                        n = full - held
                    waiting.append((row, doc_id, start, tokens[4 * start : 4 * (start + n)], total))
                    start, held = start + n, held + n
                    if held >= full - (least if cut else capacity // 2):
                        close()
                if len(rows) >= 20_000 or size >= IDS_AT_ONCE:
                    yield flush()
        if waiting:
            close()
        if rows:
            yield flush()

    return id_text(docs).mapInArrow(tidy(run), PIECES)


def pack(docs: DataFrame, **options) -> DataFrame:
    """The rows of ``sequences`` with a digest in place of the ids."""
    out = sequences(docs, **options)
    return out.select(*[F.crc32("ids").alias("ids_crc32") if c == "ids" else c for c in out.columns])
