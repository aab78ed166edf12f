"""Language identification by word-first backoff (operator 10).

A known word is scored by its log frequency in each language; an unseen word falls back to its character n-grams,
longest first, and takes the mean log frequency of the first length of which any n-gram is known. A document takes
the language of the largest sum over its words. Frequencies are shares of a language's own sample mixed with a small part
of the mean share over all languages, so an absent word has one floor in every language, however little is known of it.

The frequencies are learnt from a sample of labelled documents of bounded size: ``most_docs`` in all, as many of each
language as there are (by hash of the id), the rest of the quota unused. They are kept for ``words`` words and ``pieces``
n-grams, the same quota for each language, and fewer where ``cells`` numbers would not hold them for all languages, so the
model that goes to every task has a bounded size and no language is left out. Scoring is one narrow pass over whole texts.

Defined results: null text or text without a letter: ``und`` with score 0; nothing to learn from: all ``und``;
null doc_id: predicted, not held out, not learnt from; ties: the alphabetically first language; null lang: not learnt
from; repeated rows: one result each.
"""

from __future__ import annotations

import uuid
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import _BLOCK, _SPACE, per_batch, saved, slices, tidy, utf8
from .wordtable import Block, Rows, blocks

LETTERS = regex.compile(r"\p{L}+")
LONGEST = 5
MOST_DOCS, WORDS, GRAMS, CELLS = 10_000, 60_000, 60_000, 12_000_000
#: Part of the mean share over languages in a frequency.
BACKGROUND = 0.01


def grams(word: str, n: int) -> list[str]:
    marked = f"<{word}>" if n > 1 else word
    return [marked[i : i + n] for i in range(len(marked) - n + 1)]


class Backoff:
    """Log frequencies of words and n-grams in each language."""

    def __init__(self, languages: list[str], words: list[tuple[str, dict]], pieces: list[tuple[str, dict]]) -> None:
        self.languages = languages
        self.words, self.word_rows = self._table(words)
        self.pieces, self.piece_rows = self._table(pieces, by_length=True)

    def _table(self, rows: list[tuple[str, dict]], by_length: bool = False) -> tuple[dict[str, int], np.ndarray]:
        at = {x: k for k, x in enumerate(self.languages)}
        shares = np.zeros((len(rows), len(self.languages)))
        for i, (_, found) in enumerate(rows):
            for x, c in found.items():
                shares[i, at[x]] = c
        group = np.array([len(w) if by_length else 0 for w, _ in rows])
        for g in set(group.tolist()):
            shares[group == g] /= np.maximum(shares[group == g].sum(0), 1e-12)
        mixed = (1 - BACKGROUND) * shares + BACKGROUND * shares.mean(axis=1, keepdims=True)
        return {w: i for i, (w, _) in enumerate(rows)}, np.log(mixed)

    def of_word(self, word: str) -> np.ndarray:
        at = self.words.get(word)
        if at is not None:
            return self.word_rows[at]
        marked, get = f"<{word}>", self.pieces.get
        for n in range(min(LONGEST, len(marked)), 1, -1):
            known = [i for k in range(len(marked) - n + 1) if (i := get(marked[k : k + n])) is not None]
            if known:
                return self.piece_rows[known].sum(0) / len(known)
        known = [i for c in word if (i := get(c)) is not None]
        return self.piece_rows[known].sum(0) / len(known) if known else np.zeros(len(self.languages))


class Chunks:
    """Language scores of texts; white-space separated chunks are looked up together in a bounded table."""

    def __init__(self, model: Backoff, capacity: int = 1 << 18) -> None:
        self.model, self.width = model, len(model.languages) + 1  # scores, then the number of letter words
        self.scores, self.used = np.zeros((1 << 14, self.width)), 0
        self.rows = Rows(capacity, self._make, self._restart)

    def _restart(self) -> None:
        self.used = 0

    def vector(self, chunk: str) -> np.ndarray:
        out = np.zeros(self.width)
        for word in LETTERS.findall(chunk.lower()):
            out[:-1] += self.model.of_word(word)
            out[-1] += 1
        return out

    def _make(self, words: list[bytes], leads: list[bool]) -> np.ndarray:
        while self.used + len(words) > len(self.scores):
            self.scores = np.concatenate([self.scores, np.zeros_like(self.scores)])
        rows = np.arange(self.used, self.used + len(words))
        for row, word in zip(rows.tolist(), words):
            self.scores[row] = self.vector(word.decode("utf-8", "replace"))
        self.used += len(words)
        return rows

    def totals(self, texts: list[bytes]) -> np.ndarray:
        out = np.zeros((len(texts), self.width))
        for a, b in blocks(texts):
            if b == a + 1 and len(texts[a]) >= _BLOCK:
                for chunk in texts[a].split():
                    out[a] += self.vector(chunk.decode("utf-8", "replace"))
                continue
            block = Block(texts[a:b], _SPACE)
            if len(block.starts):
                filled = np.flatnonzero(block.counts)
                rows = self.rows.of(block)  # may grow the scores
                out[a + filled] = np.add.reduceat(self.scores[rows], block.first_word[:-1][filled], axis=0)
        return out


def learn(docs: DataFrame, most_docs: int = MOST_DOCS, words: int = WORDS, pieces: int = GRAMS, cells: int = CELLS) -> Backoff | None:
    """Fit on documents that are not held out and have a language."""
    may = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.col("lang").cast("string").alias("lang"))
    may = may.where((F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3 != 1) & F.col("lang").isNotNull())
    sizes = may.groupBy("lang").agg(F.count(F.lit(1)).alias("n"))
    languages = sorted(r["lang"] for r in sizes.select("lang").collect())  # names of the classes
    if not languages:
        return None
    quota = max(1, most_docs // len(languages))
    words, pieces = (min(x, max(1000, cells // len(languages))) for x in (words, pieces))
    share = F.least(F.lit(1.0), F.lit(float(quota)) / F.col("n"))
    place = F.pmod(F.xxhash64("doc_id"), F.lit(1 << 52)).cast("double") / F.lit(float(1 << 52))
    drawn = may.join(F.broadcast(sizes), "lang").where(place < share)  # a row for each class

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts: dict[str, Counter] = {}

        def flush() -> Iterator[pa.RecordBatch]:
            for lang, own in counts.items():
                yield pa.RecordBatch.from_pydict({"lang": pa.array([lang] * len(own), pa.string()), "key": pa.array(list(own), pa.string()), "c": pa.array(list(own.values()), pa.int64())})
            counts.clear()

        for batch in (part for whole in batches for part in slices(whole)):
            for lang, text in zip(batch.column("lang").to_pylist(), utf8(batch)):
                counts.setdefault(lang, Counter()).update(LETTERS.findall(text.decode("utf-8", "replace").lower()))
            if sum(map(len, counts.values())) > 50_000:
                yield from flush()
        yield from flush()

    sums = saved(drawn.select("text", "lang").mapInArrow(tidy(run), "lang string, key string, c long").groupBy("key", "lang").agg(F.sum("c").alias("c")), "language-words")
    best_first = Window.partitionBy("lang").orderBy(F.desc("c"), "key")
    chosen = sums.withColumn("r", F.row_number().over(best_first)).where(F.col("r") <= max(1, words // len(languages))).select("key").distinct()
    rows = sums.join(chosen, "key", "left_semi").groupBy("key").agg(F.collect_list(F.struct("lang", "c")).alias("by"))
    best = rows.orderBy("key").toArrow()  # ``words`` rows at most
    known = [(k, {x["lang"]: x["c"] for x in by}) for k, by in zip(best.column("key").to_pylist(), best.column("by").to_pylist())]
    spelt: dict[str, dict[str, float]] = {}
    for word, by in known:  # n-grams of the words kept; a word's weight is the root of its count, as unseen words are rare ones
        for n in range(1, LONGEST + 1):
            for g in grams(word, n):
                own = spelt.setdefault(g, {})
                for lang, c in by.items():
                    own[lang] = own.get(lang, 0) + c**0.5
    own = {x: sorted((g for g in spelt if x in spelt[g]), key=lambda g, x=x: (-spelt[g][x], g))[: max(1, pieces // len(languages))] for x in languages}
    taken = sorted({g for part in own.values() for g in part})
    return Backoff(languages, known, [(g, spelt[g]) for g in taken])


_CHUNKS: dict[str, Chunks] = {}


def predict(docs: DataFrame, model: Backoff | None) -> DataFrame:
    """doc_id, held_out, lang_pred, score of every document."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    held = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3 == 1, F.lit(False))
    if model is None:
        return rows.select("doc_id", held.alias("held_out"), F.lit("und").alias("lang_pred"), F.lit(0.0).alias("score"))
    sent, key = docs.sparkSession.sparkContext.broadcast(model), uuid.uuid4().hex

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        if key not in _CHUNKS:  # caches of other models go
            _CHUNKS.clear()
            _CHUNKS[key] = Chunks(sent.value)
        chunks = _CHUNKS[key]
        total = chunks.totals(utf8(batch))
        sums, n = total[:, :-1], total[:, -1]
        best = sums.argmax(1)
        odds = np.exp(np.clip((sums - sums[np.arange(len(sums)), best][:, None]) / np.sqrt(np.maximum(n, 1))[:, None], -50, 0))
        scores = np.where(n > 0, 1 / odds.sum(1), 0.0)
        names = [sent.value.languages[i] if k else "und" for i, k in zip(best.tolist(), n.tolist())]
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(names, pa.string()), pa.array(scores, pa.float64())], ["doc_id", "lang_pred", "score"])

    return per_batch(rows, run, "doc_id long, lang_pred string, score double").select("doc_id", held.alias("held_out"), "lang_pred", "score")


def languages(docs: DataFrame, **bounds: int) -> DataFrame:
    return predict(docs, learn(docs, **bounds))
