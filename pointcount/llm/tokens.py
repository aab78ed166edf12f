"""Token counts by heap-and-linked-list byte-pair merging (operator 4).

Each distinct pre-token starts as a linked list of byte symbols; a heap gives the adjacent pair of lowest
merge rank; the count is the number of initial symbols less the number of merges. No identifiers come out.
Texts are dealt with whole and in one narrow pass: no shuffle, memory bounded by a batch and a cache.

Defined results: null or empty text: 0 tokens; null doc_id: kept as null; repeated rows: one result each;
special strings inside a text count as one token each, as the library's default does.
"""

from __future__ import annotations

import heapq
import json
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import _BLOCK, Generations, id_text, per_batch, utf8
from .wordtable import ONLY_SPACES, Block, Rows, blocks

DEFAULT_VOCABULARY = "byte_bpe_50k.json"
#: A single space between two characters that are no white space always starts a pre-token.
SAFE_SPACE = re.compile(r"(?<=\S) (?=\S)")


def vocabulary_path(name: str = DEFAULT_VOCABULARY) -> str:
    from pointcount import _tokenizer_assets

    return _tokenizer_assets.path(name)


def byte_alphabet() -> dict[int, str]:
    """The printable stand-in of each byte in a byte-level vocabulary, from its rule."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {b: chr(b) for b in plain} | {b: chr(256 + i) for i, b in enumerate(rest)}


def disputed() -> list[str]:
    """Characters that two versions of the Unicode tables class differently: the ones a library may see in another way."""
    import unicodedata

    import regex

    letter, number = regex.compile(r"\p{L}"), regex.compile(r"\p{N}")
    out = []
    for c in range(0x80, 0x110000):
        if 0xD800 <= c < 0xE000:
            continue
        char, kind = chr(c), unicodedata.category(chr(c))[0]
        own = "L" if letter.match(char) else "N" if number.match(char) else ""
        if own != (kind if kind in "LN" else ""):
            out.append(char)
    return out


def seen_as(path: str, chars: list[str]) -> dict[str, str]:
    """Class of each character, L, N or neither, as the file's own pre-tokeniser has it: whether it stays with a letter or
    with a digit before it."""
    from tokenizers import Tokenizer

    split = Tokenizer.from_file(path).pre_tokenizer
    out = dict.fromkeys(chars, "")
    for kind, before in (("L", "a"), ("N", "1")):
        text = " ".join(before + c for c in chars)
        ends = {b for _, (_, b) in split.pre_tokenize_str(text)} if chars else set()
        for i, c in enumerate(chars):  # each takes three places: the one before, itself, a space
            if 3 * i + 1 not in ends:
                out[c] = kind
    return out


def ranges(chars: list[str]) -> str:
    """Characters as the ranges of a character class."""
    out: list[list[int]] = []
    for c in sorted(map(ord, chars)):
        if out and c == out[-1][1] + 1:
            out[-1][1] = c
        else:
            out.append([c, c])
    return "".join(f"\\U{a:08x}-\\U{b:08x}" for a, b in out)


def word_pattern(path: str) -> str:
    """The byte-level pre-tokeniser's fixed pattern; white space is the Unicode property, letters and numbers are those of
    this library's tables but for the characters that the file's library classes in another way."""
    import regex

    known = seen_as(path, disputed())
    classes = {}
    for kind in "LN":
        ours = regex.compile(rf"\p{{{kind}}}")
        more = ranges([c for c, k in known.items() if k == kind and not ours.match(c)])
        less = ranges([c for c, k in known.items() if k != kind and ours.match(c)])
        classes[kind] = f"[[\\p{{{kind}}}{more}]--[{less}]]" if less else f"[\\p{{{kind}}}{more}]"
    letter, number = classes["L"], classes["N"]
    return rf"(?V1)'s|'t|'re|'ve|'m|'ll|'d| ?{letter}+| ?{number}+| ?[^\p{{White_Space}}{letter}{number}]+|\p{{White_Space}}+(?!\P{{White_Space}})|\p{{White_Space}}+"


class MergeCounter:
    """Counts tokens of pre-tokens with the merge table of a byte-level BPE file."""

    def __init__(self, path: str) -> None:
        import regex

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        vocab = spec["model"]["vocab"]
        alphabet = byte_alphabet()
        self.symbol = [vocab[alphabet[b]] for b in range(256)]
        self.ranks: dict[int, int] = {}  # pair of symbols -> rank
        self.made: list[int] = []  # rank -> the symbol that the merge makes
        for rank, pair in enumerate(spec["model"]["merges"]):
            left, right = pair if isinstance(pair, list) else pair.split(" ")
            self.ranks[vocab[left] << 20 | vocab[right]] = rank
            self.made.append(vocab[left + right])
        self.special = [t["content"] for t in spec["added_tokens"]]
        self.split_special = re.compile("|".join(re.escape(s) for s in sorted(self.special, key=len, reverse=True)) or r"(?!)")
        self.words = regex.compile(word_pattern(path))

    def of_word(self, word: bytes) -> int:
        symbols = [self.symbol[b] for b in word]
        n = len(symbols)
        if n < 2:
            return n
        ranks, made = self.ranks, self.made
        # at[i]: rank of the pair that starts at place i, or -1; a heap entry is rank and place in one integer.
        at = [ranks.get(a << 20 | b, -1) for a, b in zip(symbols, symbols[1:])]
        at.append(-1)
        heap = [r << 32 | i for i, r in enumerate(at) if r >= 0]
        heapq.heapify(heap)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        done = 0
        while heap:
            top = heapq.heappop(heap)
            i, rank = top & 0xFFFFFFFF, top >> 32
            if at[i] != rank:  # the pair has gone
                continue
            j = after[i]
            k = after[i] = after[j]
            new = symbols[i] = made[rank]
            at[i] = at[j] = -1
            done += 1
            if k < n:
                before[k] = i
                r = at[i] = ranks.get(new << 20 | symbols[k], -1)
                if r >= 0:
                    heapq.heappush(heap, r << 32 | i)
            h = before[i]
            if h >= 0:
                r = at[h] = ranks.get(symbols[h] << 20 | new, -1)
                if r >= 0:
                    heapq.heappush(heap, r << 32 | h)
        return n - done


class WordCounts(Generations):
    def __init__(self, counter: MergeCounter) -> None:
        super().__init__(200_000)
        self.counter = counter

    def make(self, key: str) -> int:
        return self.counter.of_word(key.encode())


class UnitCounts:
    """Token counts of texts; text between single spaces is a unit, and units are looked up together in a bounded table."""

    capacity = 1 << 20

    def __init__(self, counter: MergeCounter) -> None:
        self.counter, self.words = counter, WordCounts(counter)
        self.lengths, self.used = np.zeros(self.capacity, np.int64), 0
        self.rows = Rows(self.capacity, self._make, self._restart)

    def _restart(self) -> None:
        self.used = 0

    def plain(self, text: str) -> int:
        c, words = self.counter, self.words
        if not any(map(text.__contains__, c.special)):
            return sum(map(words.__getitem__, c.words.findall(text)))
        parts = c.split_special.split(text)
        return sum(words[w] for part in parts for w in c.words.findall(part)) + len(parts) - 1

    def _make(self, words: list[bytes], leads: list[bool]) -> np.ndarray:
        found = []
        for word, lead in zip(words, leads):
            text = word.decode("utf-8", "replace")
            unsafe = text[-1].isspace() or (text[0].isspace() and not lead)
            found.append(-1 if unsafe else self.plain(text if lead else " " + text))
        rows = np.arange(self.used, self.used + len(found))
        self.lengths[rows] = found
        self.used += len(found)
        return rows

    def slow(self, text: bytes) -> int:
        if not text:
            return 0
        first, *rest = SAFE_SPACE.split(text.decode("utf-8", "replace"))
        return self.plain(first) + sum(self.plain(" " + x) for x in rest)

    def of(self, texts: list[bytes]) -> list[int]:
        out: list[int] = []
        for a, b in blocks(texts):
            part = texts[a:b]
            if len(part) == 1 and len(part[0]) >= _BLOCK:
                out.append(self.slow(part[0]))
                continue
            block = Block(part, ONLY_SPACES)
            lengths = self.lengths[self.rows.of(block)]
            safe = block.single.copy()
            safe[block.text[lengths < 0]] = False
            sums = np.concatenate([[0], np.cumsum(lengths)])[block.first_word]
            out += [n if ok else self.slow(t) for n, ok, t in zip((sums[1:] - sums[:-1]).tolist(), safe.tolist(), part)]
        return out


_COUNTERS: dict[str, UnitCounts] = {}


def counter_for(path: str) -> UnitCounts:
    if path not in _COUNTERS:
        _COUNTERS[path] = UnitCounts(MergeCounter(path))
    return _COUNTERS[path]


def token_counts(docs: DataFrame, path: str | None = None, limit: int = 512) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit of every document."""
    path = path or vocabulary_path()

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        texts = utf8(batch)
        counter = counter_for(path)
        counts = counter.of(texts)
        return pa.RecordBatch.from_pydict({"doc_id": batch.column("doc_id"), "n_bytes": pa.array([len(t) for t in texts], pa.int64()), "n_tokens": pa.array(counts, pa.int64()), "over_limit": pa.array([c > limit for c in counts], pa.bool_())})

    return per_batch(id_text(docs), run, "doc_id long, n_bytes long, n_tokens long, over_limit boolean")
