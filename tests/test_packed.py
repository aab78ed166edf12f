"""Packed pair streams: digests, sizes and errors as the row-by-row path gives them, without a row for each pair."""

import hashlib

import numpy as np
import pyarrow as pa
import pytest

from pointcount.operators import packed as K
from pointcount.operators.sequential import Grid, counters
from pointcount.plans import tasks as P
from pointcount.spec import SketchSpec

SF = "/root/testdata/sf0.001"
TEXTS = [(3, "One two, three one two. The end of one two\nthree!"), (11, None), (12, ""), (1, "a b a b a b a b a b a b"), (23, "éa ßb éa Zz 1 2 zz"), (2, "x " * 40), (13, f"{'w' * 60} {'y' * 54} a {'u' * 27}")]


def test_digests():
    words = sorted(["a", "é" * 20, "x" * 60, "y" * 54, "z" * 27, "ß", "w" * 53, "v" * 26, "u" * 28, "be"], key=str.encode)
    low, high = (x.reshape(-1) for x in np.meshgrid(np.arange(len(words)), np.arange(len(words))))
    want = [int(hashlib.md5(f"{words[i]}\x01{words[j]}".encode()).hexdigest()[:15], 16) for i, j in zip(low, high)]
    assert K.pair_fingerprints(pa.array(words), low, high).tolist() == want


def plain(docs, method, scale, **options):
    return P.bucket_errors(P.all_estimates(P.chunked_pairs(docs), [method], P.PAIR_SEQ, scale, **options))


def same(a, b):
    key = lambda df: sorted(tuple(r[c] for c in ("method", "true_n", "n_chunks", "n_items", "mre", "oe", "ue")) for r in df.collect())
    x, y = key(a), key(b)
    assert [r[:4] for r in x] == [r[:4] for r in y] and x
    assert np.allclose([r[4:] for r in x], [r[4:] for r in y], atol=2e-6)


CASES = [
    ("row_min_cu", "tokens", {}),  # F9
    ("flat_min", "tokens", {}),  # F5
    ("flat_min", "types", {}),  # F6
    ("row_signed", "tokens", {}),  # F11
    ("row_denoised", "tokens", {}),
    ("decay_linear_cu", "tokens", {}),  # F1
    ("decay_sqrt_cu", "tokens", {}),  # F3
    ("flat_min_cu", "tokens", {}),  # F7
    ("row_signed_cu", "tokens", {}),  # F12
    ("row_signed_cu", "tokens", {"signed_rule": "bounded"}),  # F13
    ("decay_linear_cu", "types", {}),  # F2
    ("decay_sqrt_cu", "types", {}),  # F4
    ("flat_min_cu", "types", {}),  # F8
    ("row_min_cu", "types", {}),  # F10
    ("row_signed_cu", "types", {"signed_rule": "bounded"}),  # F14
    ("row_signed_cu", "types", {}),  # F15
]


@pytest.mark.parametrize("method, scale, options", CASES)
def test_no_row_for_a_pair(spark, monkeypatch, method, scale, options):
    docs = spark.createDataFrame(TEXTS, "doc_id bigint, text string").repartition(3)
    want = plain(docs, method, scale, **options)
    monkeypatch.setattr(P, "chunked_pairs", lambda *a: pytest.fail("a row for each pair"))
    same(P.intrinsic(docs, [method], scale=scale, **options), want)


def test_runs_slices_and_passes_change_nothing(spark, monkeypatch):
    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text").repartition(5, "text")
    whole = P.intrinsic(docs, ["decay_linear_cu"]).collect()
    for name, value in (("RUN", 3000), ("SLICE", 2000), ("PASS", 20_000)):
        monkeypatch.setattr(K, name, value)
    small = P.intrinsic(docs, ["decay_linear_cu"]).collect()
    key = lambda rows: sorted((r["true_n"], r["n_items"], round(r["mre"], 5)) for r in rows)
    assert key(whole) == key(small)


def test_texts_are_split_once(spark):  # F3
    docs = spark.createDataFrame(TEXTS, "doc_id bigint, text string")
    lists = K.split_once(K.token_lists(docs), 7)
    assert "regexp" not in lists._jdf.queryExecution().optimizedPlan().toString()
    assert "chunk=3" in "".join(lists.where("chunk = 3").inputFiles())
    rows = {r["doc_id"]: (r["chunk"], r["pairs"], r["lines"]) for r in lists.collect()}
    assert rows[3] == (3, 20, "one two three one two\nthe end of one two")
    assert not {11, 12} & rows.keys() and rows[1][:2] == (1, 51)
    assert K.from_lines(pa.array([rows[3][2], "a b"])).to_pylist() == [[["one", "two", "three", "one", "two"], ["the", "end", "of", "one", "two"]], [["a", "b"]]]


@pytest.mark.parametrize("most", [5, 1 << 30, 1 << 60])
def test_numbered(most):
    rng = np.random.default_rng(3)
    values = rng.choice(rng.integers(0, most, 700), 5000)
    values[:300] = most >> 1 | np.arange(300) % 3  # neighbours
    found, number = K.numbered(values)
    want, inverse = np.unique(values, return_inverse=True)
    assert found.tolist() == want.tolist() and number.tolist() == inverse.tolist()
    assert [len(x) for x in K.numbered(values[:0])] == [0, 0]


def test_no_documents(spark):
    docs = spark.createDataFrame([(1, None), (2, "one")], "doc_id bigint, text string")
    assert P.intrinsic(docs, ["row_min_cu"]).count() == 0


RECALL = [
    ("llr", "decay_linear_cu"),  # F17
    ("llr", "decay_sqrt_cu"),  # F18
    ("llr", "row_denoised_cu"),  # F19
    ("llr", "row_min"),  # F20
    ("llr", "row_min_cu"),  # F21
    ("llr", "row_signed_cu"),  # F22
    ("pmi", "decay_linear_cu"),  # F23
    ("pmi", "decay_sqrt_cu"),  # F24
]


@pytest.mark.parametrize("score, method", RECALL)
def test_rankings_without_a_row_for_a_pair(spark, monkeypatch, score, method):
    docs = spark.read.parquet(f"{SF}/documents.parquet").repartition(5, "text")
    key = lambda df: sorted(map(tuple, df.collect()))
    want = key(P.ranking_recall_by_rows(docs, method, score, [5, 50, 300]))
    monkeypatch.setattr(P, "kept", lambda *a: pytest.fail("a row for each pair"))
    for name, value in (("RUN", 30_000), ("SLICE", 20_000)):
        monkeypatch.setattr(K, name, value)
    assert key(P.ranking_recall(docs, method, score, [5, 50, 300])) == want


def test_rankings_of_words(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    key = lambda f, **rest: sorted(map(tuple, f(docs, "row_min_cu", "pmi", [50, 300], marginals="word", **rest).collect()))
    for rest in ({}, {"scale": "types"}):
        assert key(P.ranking_recall, **rest) == key(P.ranking_recall_by_rows, **rest)
    none = docs.limit(0)
    assert [tuple(r) for r in P.ranking_recall(none, "row_min_cu", "llr", [5]).collect()] == [tuple(r) for r in P.ranking_recall_by_rows(none, "row_min_cu", "llr", [5]).collect()]


def test_leading_keeps_ties_by_their_inputs():
    score = np.array([1.0, 2.0, 2.0, 2.0, np.nan, -np.inf, 2.0004, 0.5])
    n = np.array([1, 2, 2, 2, 9, 0, 4, 5])
    assert sorted(K.leading(score, (n,), 2).tolist()) == [1, 2, 4, 6]
    assert len(K.leading(score, (n,), 8)) == 8


def test_probes_without_a_row_for_a_pair(spark, monkeypatch):  # F16
    docs, labels = (spark.read.parquet(f"{SF}/{t}.parquet") for t in ("documents", "labels"))
    docs = docs.repartition(3, "text")
    key = lambda: sorted(map(tuple, P.polarity_scores(docs, labels, ["row_min"], 2.5).collect()))
    with monkeypatch.context() as m:
        m.setattr(P, "packed_probed", lambda *a: None)
        want = key()
    assert len(want) > 100
    monkeypatch.setattr(P, "estimates", lambda *a, **b: pytest.fail("a row for each pair"))
    assert key() == want
    for name, value in (("RUN", 30_000), ("BLOCK", 512), ("PROBED", 20_000)):
        monkeypatch.setattr(K, name, value)
    assert key() == want


def test_probes_of_nothing(spark):
    docs = spark.createDataFrame([(1, "en", None), (2, "en", "one"), (3, "de", "eins zwei")], "doc_id bigint, lang string, text string")
    labels = spark.createDataFrame([(i, 0) for i in (1, 2, 3)], "doc_id bigint, toxic int")
    assert tuple(P.polarity(docs, labels, "row_min", 2.5).first())[0] == 0
    docs = docs.unionByName(spark.createDataFrame([(4, "en", "red green blue")], docs.schema))
    assert tuple(P.polarity(docs, labels, "row_min", 2.5).first())[0] == 0


@pytest.mark.parametrize("method, options", [("row_min_cu", {}), ("row_signed_cu", {}), ("row_signed_cu", {"signed_rule": "bounded"}), ("decay_linear_cu", {}), ("decay_sqrt_cu", {}), ("flat_min_cu", {})])
@pytest.mark.parametrize("d", [3, 5])
def test_steps_fold_as_single_updates(method, options, d):
    """Even shards go side by side, a hot one's rest alone: the same counters as one update at a time."""
    spec = SketchSpec(method, 16 * 8, d, layout="sharded", parts=8, **options)
    rng = np.random.default_rng(5)
    names = rng.integers(0, 1 << 60, 300)
    fps = names[np.where(rng.random(6000) < 0.3, 7, rng.integers(0, 300, 6000))]
    items, n, seen, _ = K.folded(fps, spec)
    assert (np.abs(K.cells(items, spec)).max(axis=1) <= counters(spec)).all() and n.sum() == 6000
    grids = {}
    for at, shard in zip(K.cells(fps, spec).tolist(), K.shard_numbers(fps, spec).tolist()):
        grids.setdefault(shard, Grid(spec)).update(at, 1)
    for at, shard, own in zip(K.cells(items, spec).tolist(), K.shard_numbers(items, spec).tolist(), seen.tolist()):
        assert [grids[shard].values[abs(x) - 1] * (1 if x > 0 else -1) for x in at] == own


def sent_on(tables, by, work):
    """What ``work`` makes of the rows of each key."""
    rows = pa.concat_tables([pa.Table.from_batches([t]) if isinstance(t, pa.RecordBatch) else t for t in tables])
    keys = rows.column(by).to_numpy()
    return [work((pa.scalar(k),), rows.take(pa.array(np.flatnonzero(keys == k)))) for k in np.unique(keys).tolist()]


@pytest.mark.parametrize("method, d", [("row_signed", 3), ("row_signed", 4), ("row_signed", 1), ("row_min", 3), ("flat_min", 3)])
@pytest.mark.parametrize("chunks", [1, 2])
def test_slices_ask_in_few_bytes(monkeypatch, method, d, chunks):  # F1
    monkeypatch.setattr(K, "BLOCK", 1200)
    monkeypatch.setattr(K, "PART", 300, raising=False)
    rng = np.random.default_rng(7)
    vocabulary = np.array([f"{a}{b}" for a in "abcdefghijklmnop" for b in "qrstuvwxyz"])
    lines = [" ".join(vocabulary[rng.integers(0, len(vocabulary), 40)]) for _ in range(60)] + [" ".join(["hot", "pair"] * 300)]
    spec, slices = SketchSpec(method, 1201, d), 3
    docs = pa.record_batch({"doc_id": pa.array(range(len(lines)), pa.int64()), "chunk": pa.array([i % chunks for i in range(len(lines))], pa.int32()), "lines": lines})
    exact = [{} for _ in range(chunks)]
    for i, line in enumerate(lines):
        words = line.split()
        for o in range(1, 7):
            for pair in zip(words, words[o:]):
                exact[i % chunks][tuple(sorted(pair))] = exact[i % chunks].get(tuple(sorted(pair)), 0) + 1
    made = list(K.runs(spec, slices, 7)(iter([docs])))
    asked = sent_on(made, "key", K.asking(spec, slices))
    answered = sent_on(asked, "dest", K.answering(spec))
    found = pa.concat_tables(sent_on(answered, "dest", K.answered_errors([spec], slices, {c: sum(x.values()) for c, x in enumerate(exact)}))).to_pylist()
    items = sum(map(len, exact))
    assert max(exact[0].values()) > 127  # more than a byte holds
    bytes_an_item = lambda tables: sum(len(r[c]) for t in tables for r in t.to_pylist() for c in ("a", "b")) / items
    assert bytes_an_item(asked) < 20 and bytes_an_item(answered) < 16  # 52 and 40 for d = 3 before
    for c, counts in enumerate(exact):
        fp = np.array([int(hashlib.md5("\x01".join(p).encode()).hexdigest()[:15], 16) for p in counts])
        n, at, grid = np.array(list(counts.values())), K.cells(fp, spec), {}
        for cells, own in zip(at.tolist(), n.tolist()):
            for x in dict.fromkeys(cells):
                grid[abs(x)] = grid.get(abs(x), 0) + (own if x > 0 else -own)
        seen = np.array([[grid[abs(x)] * (1 if x > 0 else -1) for x in cells] for cells in at.tolist()])
        error = (np.median(seen, axis=1) if spec.signed else seen.min(axis=1)) / n - 1
        for true_n in np.unique(n).tolist():
            own = [r for r in found if (r["chunk"], r["true_n"]) == (c, true_n)]
            assert sum(r["n_items"] for r in own) == (n == true_n).sum()
            assert np.allclose([sum(r[k] for r in own) for k in ("abs_e", "over_e", "under_e")], [f(error[n == true_n]).sum() for f in (np.abs, lambda e: np.maximum(e, 0), lambda e: np.minimum(e, 0))])
        assert sum(r["n_items"] for r in found if r["chunk"] == c) == len(n)


def test_small_numbers():
    x = np.array([0, 1, -1, 127, -127, 128, -128, 1 << 40, -(1 << 40)])
    assert K.unpacked_small(K.packed_small(x)).tolist() == x.tolist()
    assert len(K.packed_small(x[:5])) == 13 and len(K.unpacked_small(K.packed_small(x[:0]))) == 0
