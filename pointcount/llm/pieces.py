"""SentencePiece encoding and decoding by shared-prefix Viterbi (operator 2).

A text becomes marked words (the mark stands for a space and opens a word). The distinct marked words of a batch are
sorted, which lays them out as the depth-first walk of their trie; the forward state of every prefix stays on a stack,
so words that share a prefix share its forward pass. The state of a prefix is its best segmentation's score and last
piece. In a unigram model every piece may follow every other. In a BPE model two pieces may be neighbours only if
merging would leave them apart; then each prefix has exactly one permitted segmentation, the one that merging gives,
so the same forward pass yields the library's ids for either kind. Characters outside the vocabulary become byte pieces.

One narrow pass over whole texts; memory is a batch, a bounded cache of words and the stack of the longest word.

Defined results: null or empty text: no pieces; null doc_id: kept as null; repeated rows: one result each; a mark
character inside a text decodes to a space, as in the library.
"""

from __future__ import annotations

import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import _BLOCK, id_text, per_batch, utf8
from .tokens import vocabulary_path
from .wordtable import ONLY_SPACES, Block, Pool, Rows, blocks

MODEL = "piece_bpe_32k.model"
MARK = "▁"
UNITS = re.compile(f"{MARK}*[^{MARK}]+|{MARK}+")


class Lattice:
    """Forward passes over one vocabulary."""

    def __init__(self, path: str, kind: str = "bpe") -> None:
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        self.kind, n = kind, model.get_piece_size()
        plain = [i for i in range(n) if not (model.is_control(i) or model.is_unknown(i) or model.is_unused(i) or model.is_byte(i))]
        self.names = [model.id_to_piece(i) for i in range(n)]
        self.ids = {self.names[i]: i for i in plain}
        self.scores = {self.names[i]: model.get_score(i) for i in plain}
        self.byte_ids = {int(self.names[i][3:5], 16): i for i in range(n) if model.is_byte(i)}
        self.bytes = {i: b for b, i in self.byte_ids.items()}
        lengths: dict[str, set[int]] = {}
        for name in self.ids:
            lengths.setdefault(name[-2:], {1}).add(len(name))
        self.lengths = {tail: sorted(own, reverse=True) for tail, own in lengths.items()}  # by the last two characters
        self.apart: dict[tuple[str, str], bool] = {}

    def merged(self, text: str) -> list[str]:
        """Plain merging of a short text, the best-scored leftmost pair first."""
        parts = list(text)
        while True:
            best, at = None, -1
            for i in range(len(parts) - 1):
                score = self.scores.get(parts[i] + parts[i + 1])
                if score is not None and (best is None or score > best):
                    best, at = score, i
            if at < 0:
                return parts
            parts[at : at + 2] = [parts[at] + parts[at + 1]]

    def permitted(self, last: str, piece: str) -> bool:
        if self.kind != "bpe":
            return True
        key = (last, piece)
        found = self.apart.get(key)
        if found is None:
            if len(self.apart) > 1_000_000:
                self.apart.clear()
            found = self.apart[key] = self.merged(last + piece) == ([last, piece] if last else [piece])
        return found

    def forward(self, words: list[str]) -> dict[str, list[str]]:
        """Pieces of each of the sorted distinct ``words``."""
        out: dict[str, list[str]] = {}
        stack: list[tuple[float, str]] = [(0.0, "")]  # of each prefix of the word at hand: score, last piece
        before = ""
        for word in words:
            shared = 0
            for a, b in zip(before, word):
                if a != b:
                    break
                shared += 1
            del stack[shared + 1 :]
            for end in range(shared + 1, len(word) + 1):
                best = None
                tail = word[end - 2 : end] if end > 1 else word[:1]
                for length in self.lengths.get(tail, (1,)):
                    start = end - length
                    if start < 0:
                        continue
                    piece = word[start:end]
                    score = self.scores.get(piece)
                    if score is None:
                        if length > 1:
                            continue
                        score = -1e6  # one character without a piece: bytes
                    total = stack[start][0] + score
                    if (best is None or total > best[0]) and self.permitted(stack[start][1], piece):
                        best = (total, piece)
                        if self.kind == "bpe":
                            break  # the only one
                stack.append(best)
            pieces, end = [], len(word)
            while end:
                pieces.append(stack[end][1])
                end -= len(pieces[-1])
            out[word] = pieces[::-1]
            before = word
        return out

    def to_ids(self, pieces: list[str]) -> list[int]:
        out = []
        for p in pieces:
            found = self.ids.get(p)
            if found is None:
                out.extend(self.byte_ids[b] for b in p.encode())
            else:
                out.append(found)
        return out


class WordIds:
    """Ids of texts; words between single spaces are looked up together in a bounded table, new ones segmented in order."""

    capacity = 1 << 20

    def __init__(self, lattice: Lattice) -> None:
        self.lattice = lattice
        self.pool = Pool(self.capacity)
        self.rows = Rows(self.capacity, self._make, self.pool.clear)

    def learn(self, words: list[str]) -> dict[str, list[int]]:
        """Ids of marked words. Whether they give the text back is told for each document (``comes_back``)."""
        lattice = self.lattice
        return {word: lattice.to_ids(parts) for word, parts in lattice.forward(words).items()}

    def _make(self, words: list[bytes], leads: list[bool]) -> np.ndarray:
        marked = [MARK + w.decode("utf-8", "replace") for w in words]
        known = self.learn(sorted({w for w in marked if MARK not in w[1:]}))
        lengths = [len(known[w]) if w in known else -1 for w in marked]
        return self.pool.add([np.array([i for w in marked if w in known for i in known[w]], np.uint32)], lengths)

    def slow(self, text: bytes) -> np.ndarray:
        """Any text: runs of marks stay with the word that follows them."""
        if not text:
            return np.empty(0, np.uint32)
        units = UNITS.findall(MARK + text.decode("utf-8", "replace").replace(" ", MARK))
        known = self.learn(sorted(set(units)))
        return np.array([i for u in units for i in known[u]], np.uint32)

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


_WORDS: dict[tuple[str, str], WordIds] = {}


def words_for(path: str, kind: str = "bpe") -> WordIds:
    if (path, kind) not in _WORDS:
        _WORDS[path, kind] = WordIds(Lattice(path, kind))
    return _WORDS[path, kind]


def decode(lattice: Lattice, ids: list[int]) -> str:
    """Text of ids: pieces joined, runs of byte pieces read as UTF-8, marks as spaces, the first space dropped."""
    if lattice.bytes.keys().isdisjoint(ids):
        text = "".join(map(lattice.names.__getitem__, ids)).replace(MARK, " ")
        return text[1:] if text.startswith(" ") else text
    out: list[str] = []
    run = bytearray()
    for i in ids:
        if i in lattice.bytes:
            run.append(lattice.bytes[i])
            continue
        if run:
            out.append(run.decode("utf-8", "replace"))
            run.clear()
        out.append(lattice.names[i])
    if run:
        out.append(run.decode("utf-8", "replace"))
    text = "".join(out).replace(MARK, " ")
    return text[1:] if text.startswith(" ") else text


def comes_back(lattice: Lattice, ids: list[int], text: bytes) -> bool:
    """Whether the decoded ids are the very text."""
    return decode(lattice, ids).encode("utf-8", "replace") == text


def decode_documents(encoded: DataFrame, path: str | None = None, kind: str = "bpe") -> DataFrame:
    """doc_id, text of every row of ``encoded`` (doc_id, ids); null or no ids: empty text."""
    path = path or vocabulary_path(MODEL)

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        lattice = words_for(path, kind).lattice
        texts = [decode(lattice, ids or []) for ids in batch.column("ids").to_pylist()]
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(texts, pa.string())], ["doc_id", "text"])

    return per_batch(encoded.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("ids").cast("array<long>").alias("ids")), run, "doc_id long, text string")


def encode_documents(docs: DataFrame, path: str | None = None, kind: str = "bpe", with_ids: bool = False) -> DataFrame:
    """doc_id, n_pieces, ids_crc32, round_trip (the document's ids, decoded, are its very text) and, if asked for, ids."""
    path = path or vocabulary_path(MODEL)

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        words = words_for(path, kind)
        columns = [[], [], [], []]
        texts = utf8(batch)
        for at in range(0, len(texts), 512):
            part = texts[at : at + 512]
            for text, ids in zip(part, words.of(part)):
                columns[0].append(len(ids))
                columns[1].append(zlib.crc32(ids.astype("<u4").tobytes()))
                own = ids.tolist()
                columns[2].append(comes_back(words.lattice, own, text))
                columns[3].append(own if with_ids else None)
        arrays = [batch.column("doc_id"), pa.array(columns[0], pa.int64()), pa.array(columns[1], pa.int64()), pa.array(columns[2], pa.bool_())]
        names = ["doc_id", "n_pieces", "ids_crc32", "round_trip"]
        if with_ids:
            arrays.append(pa.array(columns[3], pa.list_(pa.int64())))
            names.append("ids")
        return pa.RecordBatch.from_arrays(arrays, names)

    return per_batch(id_text(docs), run, "doc_id long, n_pieces long, ids_crc32 long, round_trip boolean" + (", ids array<long>" if with_ids else ""))
