"""Quality rules by repetition coverage (operator 9).

Rolling hashes of word n-grams of several lengths, in numpy, mark the words that lie inside n-grams found twice or
more in a text; the verdict measures the characters of those words and of repeated lines against all characters.
One narrow pass over whole texts: no shuffle, memory bounded by a batch.

Defined results: null or empty text: zero counts, which fail the base rule; null doc_id: kept as null; repeated
rows: one result each; ties do not arise.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import id_text, per_batch, utf8, window_hashes, word_hashes

#: n-gram length -> largest share of characters inside repeated n-grams of that length; the base rule's length is among them.
COVERAGE_LIMITS = {3: 0.60, 5: 0.30, 10: 0.25}
LINE_COVERAGE_LIMIT = 0.30
BASE_WINDOW, BASE_SHARE, BASE_WORDS = 5, 20, 10
SYMBOLS = b"#*$%&|<>"


def in_repeats(hashes: np.ndarray, n: int, total: int) -> np.ndarray | None:
    """Mask of the words inside windows of ``n`` words that are found twice or more; None if there are none."""
    if len(hashes) < 2:
        return None
    ranked = np.sort(hashes)  # values alone sort several times faster than positions
    if not (ranked[1:] == ranked[:-1]).any():
        return None
    order = np.argsort(hashes, kind="stable")
    ranked = hashes[order]
    same = ranked[1:] == ranked[:-1]
    twice = np.zeros(len(hashes), bool)
    twice[1:] |= same
    twice[:-1] |= same
    starts = order[twice]
    marks = np.zeros(total + 1, np.int64)
    marks[starts] += 1
    marks[starts + n] -= 1  # starts are distinct, so plain indexing adds each once
    return np.cumsum(marks[:-1]) > 0


def measure(text: bytes, limits: dict[int, float], line_limit: float) -> tuple:
    h, starts, ends = word_hashes(text)
    n, word_bytes = len(h), int((ends - starts).sum())
    word_chars = word_bytes if text.isascii() else word_bytes - (len(text) - len(text.decode("utf-8", "replace")))
    n_symbols = len(text) - len(text.translate(None, SYMBOLS))
    seen, n_dup_lines, dup_line_bytes = set(), 0, 0
    for line in text.split(b"\n"):
        if line in seen:
            if core := line.split():
                n_dup_lines += 1
                dup_line_bytes += sum(map(len, core))
        else:
            seen.add(line)
    n_repeat, coverage, chars, none_yet = 0, [], None, False
    for length in sorted({BASE_WINDOW, *limits}):
        # A repeated window holds repeated shorter ones, so after a length without any there are none.
        mask = None if none_yet else in_repeats(window_hashes(h, length), length, n)
        none_yet |= mask is None
        if mask is not None and length == BASE_WINDOW:
            n_repeat = int(mask.sum())
        if length in limits:
            if mask is None:
                coverage.append(0.0)
            else:
                chars = word_lengths(text, starts, ends) if chars is None else chars
                coverage.append(float(chars[mask].sum()) / word_chars)
    base_failed = n < BASE_WORDS or 100 * n_repeat > BASE_SHARE * n
    lines = dup_line_bytes / max(1, word_bytes)
    kept = not base_failed and lines <= line_limit and all(c <= limits[k] for k, c in zip(sorted(limits), coverage))
    return n, word_chars, n_symbols, n_dup_lines, n_repeat, base_failed, kept, max(coverage, default=0.0), lines


def word_lengths(text: bytes, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Code points of each word."""
    if text.isascii():
        return ends - starts
    before = np.zeros(len(text) + 1, np.int64)
    np.cumsum((np.frombuffer(text, np.uint8) & 0xC0) != 0x80, out=before[1:])
    return before[ends] - before[starts]


def quality_rules(docs: DataFrame, limits: dict[int, float] | None = None, line_limit: float = LINE_COVERAGE_LIMIT) -> DataFrame:
    """Counts, base rule, verdict and the two coverages of every document."""
    limits = dict(COVERAGE_LIMITS if limits is None else limits)
    names = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "ngram_coverage", "line_coverage"]
    types = [pa.int64()] * 5 + [pa.bool_()] * 2 + [pa.float64()] * 2

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        rows = list(zip(*(measure(t, limits, line_limit) for t in utf8(batch))))
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), *(pa.array(c, t) for c, t in zip(rows, types))], ["doc_id", *names])

    kinds = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, ngram_coverage double, line_coverage double"
    return per_batch(id_text(docs), run, f"doc_id long, {kinds}")


def kept_documents(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` that pass, with their own columns: one pass, nothing joined."""
    names = docs.columns
    limits, line_limit = dict(COVERAGE_LIMITS), LINE_COVERAGE_LIMIT

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        keep = [measure(t, limits, line_limit)[6] for t in utf8(batch)]
        return batch.filter(pa.array(keep, pa.bool_()))

    return per_batch(docs.select(*(F.col(f"`{c}`") for c in names)), run, docs.schema)
