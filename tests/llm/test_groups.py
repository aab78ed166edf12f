"""Line dedup, near-duplicate groups, neighbours and sharding against plain versions."""

import hashlib
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from pointcount.llm import curve, lines, neardup, neighbours


@pytest.fixture(scope="module")
def corpus():
    """Copies, near copies, a crowd of near copies, shared lines, nulls, empty and short texts, repeated rows."""
    rng = random.Random(7)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(rng.randint(2, 6)))
    texts = [" ".join(word() for _ in range(rng.randint(0, 60))) for _ in range(120)]
    base = [word() for _ in range(120)]
    for k in range(80):  # from slight to heavy changes
        own = list(base)
        for _ in range(k // 4):
            own[rng.randrange(len(own))] = word()
        texts.append(" ".join(own))
    texts += [texts[5]] * 6 + [texts[5].upper(), "a b c", "A  b\tc", "a b", "", None, " \n\t "]
    shared = ["This passage is long enough to be shared.", "another line of more than twenty characters"]
    texts += ["\n".join([word() * 3, shared[i % 2], f" {shared[0].upper()} ", word()]) for i in range(12)] + ["tail\r\n " + shared[0]]
    rows = list(enumerate(texts))
    rows.append(rows[3])
    return [(i, t, "s", 0) for i, t in rows] + [(None, texts[5], "s", 0)]


@pytest.fixture(scope="module")
def docs(spark, corpus):
    return spark.createDataFrame(corpus, "doc_id long, text string, kept string, component_id int")


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], "doc_id long, text string")


def plain_key(line):
    line = line.strip(" \t\n\v\f\r")
    return "".join(c.lower() if "A" <= c <= "Z" else c for c in line)


def plain_lines(corpus, skip=()):
    holders = {}
    for i, t, *_ in corpus:
        for k in {plain_key(x) for x in (t or "").split("\n")}:
            if i is not None and i not in skip and len(k) >= 20:
                holders.setdefault(k, set()).add(i)
    keeper = {k: max(v) for k, v in holders.items() if len(v) >= 3}
    out = {}
    for i, t, *_ in corpus:
        own = (t or "").split("\n")
        kept = [x for x in own if i is None or keeper.get(plain_key(x), i) == i]
        out[i] = (len(own), len(own) - len(kept), hashlib.sha256("\n".join(kept).encode()).hexdigest())
    return out


@pytest.mark.parametrize("most", [lines.BROADCAST_BYTES, -1])
def test_line_dedup(docs, corpus, none, most):
    rows = lines.digests(lines.dedup_lines(docs, broadcast_bytes=most)).collect()
    assert len(rows) == len(corpus)
    want = plain_lines(corpus)
    assert {r["doc_id"]: (r["n_lines"], r["n_dropped"], r["kept_sha256"]) for r in rows} == want
    assert any(n for _, n, _ in want.values())
    assert lines.dedup_lines(none, broadcast_bytes=most).collect() == []


def held(state):
    """What a state says: references, common keys, and what its filters let through of all keys."""
    refs = {tuple(r) for r in state.refs.select("k1", "k2", "doc_id").collect()}
    common = {tuple(r) for r in state.common.collect()}
    shards = {r["shard"]: lines.CuckooFilter.from_bytes(r["filter"]) for r in state.filters.collect()}
    keys = sorted({k1 for k1, _, _ in refs})
    through = {k for k in keys if k % state.shards in shards and shards[k % state.shards].contains(np.array([k], np.int64).astype(np.uint64))[0]}
    return refs, common, through


def test_line_dedup_is_incremental(spark, docs, corpus):
    """Batches of insertions and deletions give the state and the texts that a rebuild gives."""
    gone = spark.createDataFrame([(r[0],) for r in corpus if r[0] is not None and r[0] >= 222], "doc_id long")
    state = lines.begin(docs.where("doc_id < 215"), shards=4)
    state = lines.revise(state, docs.where("doc_id >= 215"), None)
    refs, common, through = held(state)
    assert (refs, common) == held(lines.begin(docs, shards=4))[:2] and {k for k, *_ in common} <= through
    assert len(through - {k for k, *_ in common}) <= 2
    state = lines.revise(state, docs.where("doc_id = 216"), gone)  # one that is there already changes nothing
    refs, common, through = held(state)
    whole = lines.begin(docs.where("doc_id < 222"), shards=4)
    assert (refs, common) == held(whole)[:2] and {k for k, *_ in common} <= through
    want = plain_lines(corpus, {r["doc_id"] for r in gone.collect()})
    for most in (lines.BROADCAST_BYTES, -1):
        rows = lines.digests(lines.dedup_lines(docs.where("doc_id < 222"), state=state, broadcast_bytes=most)).collect()
        assert rows and all((r["n_lines"], r["n_dropped"], r["kept_sha256"]) == want[r["doc_id"]] for r in rows)
    assert lines.revise(state) is state
    empty = lines.revise(state, None, docs.select("doc_id"))
    assert held(empty)[:2] == (set(), set())


def test_cuckoo_filter():
    rng = np.random.default_rng(1)
    keys = rng.integers(1, 1 << 63, 5000)
    f = lines.CuckooFilter(len(keys))
    for k in keys:
        f.insert(int(k))
    assert f.contains(keys).all()
    assert f.contains(rng.integers(1, 1 << 63, 20_000)).mean() < 0.01
    f = lines.CuckooFilter.from_bytes(f.to_bytes())
    assert all(f.delete(int(k)) for k in keys[:2500])
    assert f.contains(keys[2500:]).all() and f.contains(keys[:2500]).mean() < 0.01


def plain_groups(corpus):
    sets = {}
    for i, t, *_ in corpus:
        w = (t or "").encode().lower().split()
        sets[i] = {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())
    up = {i: i for i in sets if i is not None}

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    own = sorted(up)
    for x in own:
        for y in own:
            if x < y and sets[x] and sets[y] and 100 * len(sets[x] & sets[y]) >= 75 * len(sets[x] | sets[y]):
                a, b = sorted((root(x), root(y)))
                up[b] = a
    return {i: (len(sets[i]), root(i) if i is not None else None, i is None or root(i) == i) for i in sets}


@pytest.mark.parametrize("chunk,most", [(1024, 1 << 20), (8, 0)])
def test_near_duplicates(docs, corpus, none, chunk, most):
    rows = neardup.near_duplicates(docs, chunk=chunk, most_bytes=most).collect()
    assert len(rows) == len(corpus)
    assert {r["doc_id"]: (r["n_shingles"], r["component_id"], r["kept"]) for r in rows} == plain_groups(corpus)
    if chunk == 8:
        assert neardup.near_duplicates(none).collect() == []


def test_near_duplicates_across_chunks_of_a_bucket(spark, monkeypatch):
    """Pairs that share one large bucket only and fall into different chunks of it."""
    monkeypatch.setattr(neardup, "band_buckets", lambda reps: reps.select("doc_id", F.lit(1).cast("long").alias("bucket")))
    rng = random.Random(11)
    rows = []
    for k in range(24):
        words = [f"w{rng.randrange(10**9)}" for _ in range(90)]
        rows += [(k, " ".join(words)), (100 + k, " ".join(words[:-3]))]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert {r["doc_id"]: r["component_id"] for r in neardup.near_duplicates(docs, chunk=4).collect()} == {i: i % 100 for i, _ in rows}


def test_families_of_many_chunks(spark):
    """Crowds of near copies, and loose crowds below the threshold, over many chunks: what plain pairs give."""
    rng = random.Random(12)
    rows, base = [], [f"w{rng.randrange(10**9)}" for _ in range(100)]
    for k in range(60):  # a family in which some pairs fall below the threshold
        own = list(base)
        for _ in range(rng.randint(0, 3)):
            own[rng.randrange(100)] = f"x{rng.randrange(10**9)}"
        rows.append((k, " ".join(own)))
    for k in range(40):  # half of the words are shared: alike in many slots, linked with none or one
        rows.append((100 + k, " ".join(base[:60] + [f"y{k // 2}z{i}" for i in range(40 + k % 2)])))
    want = {i: r[1] for i, r in plain_groups([(i, t) for i, t in rows]).items()}
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    for agree in (neardup.AGREE, 0.2):
        assert {r["doc_id"]: r["component_id"] for r in neardup.near_duplicates(docs, chunk=6, agree=agree).collect()} == want


def test_heavy_nodes(spark, monkeypatch):
    monkeypatch.setattr(neardup, "HEAVY", 3)
    edges = spark.createDataFrame([(0, i) for i in range(1, 30)] + [(30 + i, 31 + i) for i in range(20)] + [(7, 45)], "lo long, hi long")
    assert {r["component"] for r in neardup.components(edges).collect()} == {0}


def test_few_edges_take_no_turns(spark, monkeypatch):
    """A union-find on the driver gives what stars in turn give, and writes its edges once."""
    rng = random.Random(13)
    rows = [tuple(sorted(rng.sample(range(-200, 200), 2))) for _ in range(150)] + [(i, i + 1) for i in range(300, 420)]
    edges, calls, real = spark.createDataFrame(rows, "lo long, hi long"), [], neardup.saved
    monkeypatch.setattr(neardup, "saved", lambda df, name: calls.append(name) or real(df, name))
    few = {r["doc_id"]: r["component"] for r in neardup.components(edges).collect()}
    assert len(calls) == 1
    assert neardup.components(edges.limit(0)).collect() == []
    monkeypatch.setattr(neardup, "FEW", 0)
    monkeypatch.setattr(neardup, "HEAVY", 3)
    assert {r["doc_id"]: r["component"] for r in neardup.components(edges).collect()} == few
    assert len(calls) > 4


def test_signature_estimates_similarity():
    rng = np.random.default_rng(2)
    for n in (40, 300, 3000):
        a = rng.integers(0, 1 << 63, n).astype(np.uint64)
        b = np.concatenate([a[: int(0.9 * n)], rng.integers(0, 1 << 63, n - int(0.9 * n)).astype(np.uint64)])
        true = len(np.intersect1d(a, b)) / len(np.union1d(a, b))
        same = (neardup.marks_of(neardup.super_minhash(a)) == neardup.marks_of(neardup.super_minhash(b))).mean()
        assert abs(same - true) < 0.14
    assert len(set((neardup.super_minhash(np.arange(1, 20, dtype=np.uint64)) >> np.uint64(53)).tolist())) > 1


def test_stars_join_chains(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(40) if i % 10 != 9] + [(100, 200), (200, 300)], "lo long, hi long")
    got = {r["doc_id"]: r["component"] for r in neardup.components(edges).collect()}
    assert got == {i: i // 10 * 10 for i in range(41) if i % 10 and i < 40} | {200: 100, 300: 100}


def test_neighbours(spark):
    rng = np.random.default_rng(3)
    x = rng.normal(size=(1500, 16)).astype(np.float32)
    x[700:720] = x[100]
    rows = [(i, v.tolist()) for i, v in enumerate(x)]
    odd = [(3000, None), (3100, [0.0] * 16), (3200, [1.0, None] + [0.0] * 14), (3300, [float("nan")] * 16), (3400, [1.0]), (None, [1.0] * 16)]
    table = spark.createDataFrame(rows + odd, "vec_id long, embedding array<float>").withColumn("score", F.lit("x"))
    got = {}
    for r in neighbours.nearest(table, pivots=64, posted=40, segment=400, pass_bytes=600).collect():
        got.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"], r["score"]))
    assert set(got) == set(range(0, 1500, 100))
    hits, y = [], x.astype(float)
    for q, found in got.items():
        d = np.sqrt(((y - y[q]) ** 2).sum(1))
        d[q] = np.inf
        want = np.lexsort((np.arange(len(d)), d))[:10]
        found = sorted(found)
        assert [f[0] for f in found] == list(range(1, 11)) and all(f[2] == d[f[1]] for f in found)
        hits.append(len({f[1] for f in found} & set(want.tolist())) / 10)
    assert np.mean(hits) >= 0.9 and [f[1] for f in sorted(got[100])] == list(range(700, 710))
    assert neighbours.nearest(table.limit(0)).collect() == []
    assert len(neighbours.nearest(table.where("vec_id in (0, 5, 9)")).collect()) == 2


def test_neighbours_recall_at_the_defaults(spark):
    """The query's own settings on the given vectors: recall, and how few rows are reranked."""
    table = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet")
    rows = table.collect()
    ids, x = np.array([r["vec_id"] for r in rows]), np.array([r["embedding"] for r in rows], float)
    got = {}
    for r in neighbours.nearest(table).collect():
        got.setdefault(r["query_id"], set()).add(r["vec_id"])
    hits = []
    for q, found in got.items():
        d = np.sqrt(((x - x[ids == q][0]) ** 2).sum(1))
        d[ids == q] = np.inf
        hits.append(len(found & set(ids[np.lexsort((ids, d))[:10]].tolist())) / 10)
    assert len(hits) == (ids % 100 == 0).sum() and np.mean(hits) >= 0.9


def test_footrule_over_files():
    """What the files add up to is the footrule distance of orders cut after the posted places."""
    rng = np.random.default_rng(4)
    x, pivots = rng.normal(size=(60, 8)), rng.normal(size=(20, 8))
    near = neighbours.orders(x, pivots, 6)
    place = np.full((60, 20), 6)
    np.put_along_axis(place, near.astype(int), np.arange(6)[None], axis=1)
    for i in range(5):
        foot = np.abs(place - place[i]).sum(1)
        gain = neighbours.Segment(np.arange(60), x, near, 20).shared(near[i])
        assert (foot + gain == foot.max() + gain[foot.argmax()]).all()


def test_hilbert_curve_steps(spark):
    for n, bits in ((2, 3), (3, 2), (4, 2)):
        side = 1 << bits
        axes = [f"x{i}" for i in range(n)]
        grid = spark.range(side**n).select(*[F.expr(f"(id div {side**i}) % {side}").alias(f"a{i}") for i in range(n)])
        rows = curve.with_curve(grid.select("*", *[F.col(f"a{i}").alias(f"x{i}") for i in range(n)]), axes, bits).orderBy("curve").collect()
        assert [r["curve"] for r in rows] == list(range(side**n))
        assert all(sum(abs(p[f"a{i}"] - q[f"a{i}"]) for i in range(n)) == 1 for p, q in zip(rows, rows[1:]))


@pytest.mark.parametrize("law", ["rows", "bytes", "key"])
def test_sharding(docs, corpus, none, law):
    rows = curve.shard(docs, 7, law).collect()
    assert len(rows) == len(corpus)
    slots = {}
    for r in rows:
        slots.setdefault(r["shard"], []).append(r["slot"])
        text = dict((i, t) for i, t, *_ in corpus)[r["doc_id"]] or ""
        import zlib

        assert r["size"] == len(text.encode()) + 16 and r["text_crc32"] == zlib.crc32(text.encode()) and r["law"] == law
        assert 0 <= r["shard"] < 7
        if law == "key":
            assert r["grown_shard"] in (r["shard"], 7)
        else:
            assert r["grown_shard"] is None
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    if law == "rows":
        assert max(map(len, slots.values())) - min(map(len, slots.values())) <= 1
    assert curve.shard(none, 7, law).collect() == []
    plan = curve.shard(docs, 7, law)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan


def test_pipeline(spark, monkeypatch):
    import corpus_pipeline as C

    sf = "/root/testdata/sf0.001"
    docs, sizes = spark.read.parquet(f"{sf}/documents.parquet"), []
    for name, stage in C.STAGES:
        out = stage(spark, docs, sf)
        if name != "packing":
            assert out.columns == docs.columns
        rows = {r["doc_id"] for r in out.select("doc_id").collect()}
        if name == "near_duplicates":  # the shuffled way, for more ids than are sent to every task
            with monkeypatch.context() as m:
                m.setattr(C, "sent_ids", lambda ids: None)
                assert rows == {r["doc_id"] for r in stage(spark, docs, sf).select("doc_id").collect()}
        assert rows <= {r["doc_id"] for r in docs.select("doc_id").collect()}
        sizes.append(len(rows))
        docs = out
    assert sizes[0] > sizes[1] >= sizes[2] > sizes[3] == sizes[4]
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    first = C.quality_classifier(spark, spark.read.parquet(f"{sf}/documents.parquet"), sf).join(labels, "doc_id")
    assert first.where("quality = 0").count() <= 1


def test_stages_take_odd_tables(spark):
    """Nulls in every column, empty and long texts, repeated rows, no rows, and extra columns of clashing names."""
    import corpus_pipeline as C

    sf = "/root/testdata/sf0.001"
    plain = "One day the river rose above the old stone bridge and nobody in the valley knew what to do about that."
    texts = [plain, plain, None, "", "word " * 4, " ".join(f"w{i}" for i in range(70_000)), "x" * 100_000 + " " + plain, plain.replace("river", "water")]
    rows = [(i, t, None if i % 2 else "en", None, i, f"c{i}", 2.0, None, i) for i, t in enumerate(texts)]
    rows += [rows[0], (None, plain, "en", "s", None, None, None, None, None), (None, None, None, None, None, None, None, None, None)]
    schema = "doc_id long, text string, lang string, source string, n_chars long, n_lines string, n_dropped double, kept_text int, _doc long"
    extra = ", kept string, component_id int, score string, predicted string, shard int, ids int, start int"
    table = spark.createDataFrame([(*r, "k", 1, "s", "p", 3, 4, 5) for r in rows], schema + extra)
    for docs in (table, table.limit(0)):
        for name, stage in C.STAGES:
            out = stage(spark, docs, sf)
            got = out.collect()
            assert len(got) <= docs.count() or name == "packing"
            if name != "packing":
                assert out.columns == docs.columns
                extras = {r["_doc"]: r["kept"] for r in got}
                assert all(x == "k" for x in extras.values())
    kept = {r["doc_id"] for r in C.near_duplicates(spark, table, sf).collect()}
    assert 1 not in kept and {0, 2, 3, None} <= kept  # the copy goes; rows without words or id stay
    assert [r["doc_id"] for r in C.quality_rules(spark, table.where("doc_id in (2, 3, 4)"), sf).collect()] == []
