"""Properties that hold for every stream: bounds, order of methods, combination, run lengths, edge streams."""

import random

import pyarrow as pa
import pytest

from pointcount.operators import sequential
from pointcount.operators.algebra import append, build, combine
from pointcount.operators.estimate import estimate
from pointcount.operators.measure import mre, mre_split, spearman, topk_recall
from pointcount.operators.sequential import Grid
from pointcount.operators.streams import restrict
from pointcount.plans.planner import choose_layout, sized
from pointcount.spec import METHODS, SketchSpec


def model(spec, cells, updates):
    """The rules on a plain dictionary, written apart from the kernel."""
    grid, tokens, windows = {}, 0, 0
    for item, c in updates:
        own = cells[item]
        if spec.update == "add":
            for k in own:
                grid[k] = grid.get(k, 0) + c
        else:
            level = min(grid.get(k, 0) for k in own) + c
            for k in own:
                grid[k] = max(grid.get(k, 0), level)
        tokens += c
        while spec.update.startswith("decay") and tokens >= spec.window * (windows + 1):
            windows += 1
            most = windows if spec.update == "decay_linear" else next(r for r in range(windows + 1) if r * r >= windows)
            grid = {k: v - 1 if 0 < v <= most else v for k, v in grid.items()}
    return {k: v for k, v in grid.items() if v}


@pytest.mark.parametrize("seed", range(6))
def test_kernel_against_model_and_order_of_methods(seed):
    rng = random.Random(seed)
    items = [f"i{k}" for k in range(30)]
    updates = [(rng.choice(items[: rng.randint(1, 30)]), rng.choice([1, 1, 1, 3])) for _ in range(400)]
    truth = {x: sum(c for y, c in updates if y == x) for x in items}
    cells = {x: [k * 7 + rng.randrange(7) for k in range(3)] for x in items}
    est, windows = {}, 0
    for method in ("row_min", "row_min_cu", "decay_sqrt_cu", "decay_linear_cu"):
        spec = SketchSpec(method, 7, 3)
        want = model(spec, cells, updates)
        if method != "row_min":
            grid = Grid(spec)
            for x, c in updates:
                grid.update([k + 1 for k in cells[x]], c)
            assert {i: v for i, v in enumerate(grid.values) if v} == want
            windows = grid.windows
        est[method] = {x: min(want.get(k, 0) for k in cells[x]) for x in items}
    for x in items:
        assert truth[x] <= est["row_min_cu"][x] <= est["row_min"][x]
        assert truth[x] - windows <= est["decay_linear_cu"][x] <= est["decay_sqrt_cu"][x] <= est["row_min_cu"][x]


@pytest.mark.parametrize("rule", ["jump", "bounded"])
def test_run_lengths(rule):
    for method in ("row_min_cu", "row_signed_cu"):
        rng = random.Random(5)
        a, b = Grid(SketchSpec(method, 5, 3, signed_rule=rule)), Grid(SketchSpec(method, 5, 3, signed_rule=rule))
        for _ in range(200):
            at, c = [(k * 5 + rng.randrange(5) + 1) * (rng.choice([-1, 1]) if method == "row_signed_cu" else 1) for k in range(3)], rng.randint(1, 5)
            a.update(at, c)
            for _ in range(c):
                b.update(at, 1)
        assert a.values == b.values


@pytest.mark.parametrize("method", [m for m in METHODS if METHODS[m][1] != "add" and "denoised" not in m])
@pytest.mark.parametrize("few", [1, 4, 1000])
def test_lockstep_is_the_plain_fold(method, few, monkeypatch):
    """Many shards side by side, with repeats, uneven lengths and cuts anywhere, give each shard's own fold."""
    monkeypatch.setattr(sequential, "FEW", few)
    monkeypatch.setattr(sequential, "ROWS", 97)
    monkeypatch.setattr(sequential, "LOCKSTEP_BYTES", 8 * 5 * 18)
    rng, spec = random.Random(3), SketchSpec(method, 6, 3)
    rows, want = [], {}
    for shard in range(23):
        grid = Grid(spec)
        for _ in range(rng.choice([0, 1, 5, 40, 300])):
            at = [(0 if spec.family == "flat" else 6 * k) + rng.randrange(2) + 1 for k in range(3)]
            at, c = [-x if spec.signed and rng.random() < 0.5 else x for x in at], rng.choice([1, 1, 1, 4])
            for _ in range(rng.choice([1, 1, 3])):
                rows.append((shard, sequential.UPDATE, 0, c, at))
                grid.update(at, c)
        if grid.tokens:
            want[shard] = ({i: v for i, v in enumerate(grid.values) if v}, grid.tokens, grid.windows)
    names = ["shard", "kind", "x", "c", "at"]
    table = pa.table([pa.array(x, t) for x, t in zip(zip(*rows), (pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.list_(pa.int64())))], names)
    got = {}
    for batch in sequential.fold(spec)(iter(table.to_batches(max_chunksize=61))):
        for shard, cell, val, _, windows in zip(*(c.to_pylist() for c in batch.columns)):
            own = got.setdefault(shard, ({}, [], []))
            if cell < 0:
                own[1].append(val)
                own[2].append(windows)
            else:
                own[0][cell] = val
    assert {s: (g, *t, *w) for s, (g, t, w) in got.items()} == want


@pytest.mark.parametrize("method", [m for m in METHODS if METHODS[m][1] != "add" and "denoised" not in m])
def test_append_goes_on(spark, method):
    """Built in two goes, the same grid and totals as built in one, for every layout that keeps one fold a shard."""
    stream = items(spark, 400)
    for layout, parts in (("global", 1), ("sharded", 3)):
        spec = SketchSpec(method, 12, layout=layout, parts=parts)
        whole = build(stream, spec, ["seq"])
        two = append(build(stream.where("seq < 250"), spec, ["seq"]), stream.where("seq >= 250"), ["seq"])
        assert grid_of(two) == grid_of(whole) and two.totals.first() == whole.totals.first()


def test_no_window_closes(spark):
    """Fewer tokens than counters: decays are the plain conservative sketch."""
    stream = items(spark, 30)
    grids = [grid_of(build(stream, SketchSpec(m, 16), ["seq"])) for m in ("row_min_cu", "decay_linear_cu", "decay_sqrt_cu")]
    assert grids[0] == grids[1] == grids[2]


def test_sizes(spark):
    assert SketchSpec.from_budget("row_min", 1000, 3).w == 333
    spec = SketchSpec.blocks("row_min_cu", 10_000)
    assert (spec.parts, spec.width, spec.layout) == (52, 64, "sharded") and SketchSpec.blocks("row_min", 10_000).w == spec.w
    with pytest.raises(ValueError):
        SketchSpec("row_denoised_cu", 1)
    assert sized("row_min_cu", {"tokens": 970, "types": 100, "chunks": 2}, "tokens", d=1, block=10).parts == 5


def test_restrict_keeps_every_occurrence(spark):
    pairs = spark.createDataFrame([("s", "t")] * 3 + [("t", "s"), ("s", "u"), ("t", "t"), ("s", "s")], "w1 string, w2 string")
    seeds, tests = spark.createDataFrame([("s",)], "word string"), spark.createDataFrame([("t",), ("v",)], "word string")
    assert sorted(tuple(r) for r in restrict(pairs, seeds, tests).collect()) == [("s", "t")] * 3 + [("t", "s")]


def test_what_is_broadcast_is_counted(spark):
    stream = items(spark, 200)
    built = build(stream, SketchSpec("row_min", 64))
    want = {r["item"]: r["est"] for r in estimate(built, stream).collect()}
    for strategy in ("broadcast_probes", "broadcast_sketch"):
        df = estimate(built, stream, strategy, max_broadcast=10)
        assert {r["item"]: r["est"] for r in df.collect()} == want
        assert "BroadcastHashJoin" not in df._jdf.queryExecution().optimizedPlan().toString() and "(strategy=broadcast)" not in df._jdf.queryExecution().optimizedPlan().toString()


def items(spark, n=300, seed=1):
    rng = random.Random(seed)
    rows = [(f"w{min(int(rng.paretovariate(0.8)), 60)}", 1, i) for i in range(n)]
    return spark.createDataFrame(rows, "item string, c bigint, seq bigint")


def grid_of(sketch):
    return sorted(tuple(r) for r in sketch.cells.where("val <> 0").collect())


def test_layouts_and_partitions(spark):
    stream = items(spark)
    for method in ("row_min", "flat_min", "row_signed"):
        spec = SketchSpec(method, 16)
        a, b = stream.where("seq % 3 = 0"), stream.where("seq % 3 <> 0")
        assert grid_of(combine(build(a, spec), build(b, spec))) == grid_of(build(stream.repartition(7), spec))
    for layout in ("global", "combine", "sharded"):
        for method in ("row_min_cu", "decay_linear_cu", "row_signed_cu", "flat_min_cu"):
            spec = SketchSpec(method, 16, layout=layout, parts=1 if layout == "global" else 3)
            assert grid_of(build(stream, spec, ["seq"])) == grid_of(build(stream.repartition(5, "item"), spec, ["seq"]))
    truth = {r["item"]: r["n"] for r in stream.groupBy("item").count().withColumnRenamed("count", "n").collect()}
    for layout in ("combine", "sharded"):
        est = estimate(build(stream, SketchSpec("row_min_cu", 16, layout=layout, parts=4), ["seq"]), stream)
        assert all(r["est"] >= truth[r["item"]] for r in est.collect())


def test_unbiased_and_exact_when_wide(spark):
    stream = items(spark, 200)
    truth = {r["item"]: r["n"] for r in stream.groupBy("item").count().withColumnRenamed("count", "n").collect()}
    for method in METHODS:
        if method.startswith("decay") or "denoised" in method:
            continue
        spec = SketchSpec(method, 1_000_003)
        assert {r["item"]: r["est"] for r in estimate(build(stream, spec, ["seq"]), stream).collect()} == truth
    assert choose_layout(SketchSpec("row_min", 10), 10**9, 100).layout == "global"
    assert choose_layout(SketchSpec("row_min_cu", 1000), 10**9, 100).layout == "combine"
    wide = choose_layout(SketchSpec("row_min_cu", 10**8), 10**9, 100)
    assert wide.layout == "sharded" and wide.width * 3 * 40 <= 257 << 20


def test_edge_streams(spark):
    none = spark.createDataFrame([], "item string, c bigint, seq bigint")
    probe = spark.createDataFrame([("x",)], "item string")
    nulls = spark.createDataFrame([(None, 1, 0), ("é漢", None, 1), ("é漢", 2, 2)], "item string, c bigint, seq bigint")
    for method in METHODS:
        spec = SketchSpec(method, 8)
        empty = build(none, spec.of(spec.grid), ["seq"]).answering(method)
        assert estimate(empty, probe).first()["est"] == 0
        some = build(nulls, spec.of(spec.grid), ["seq"])
        assert some.totals.first()["n_tokens"] == 2
    minus = spark.createDataFrame([("x", -1, 0)], "item string, c bigint, seq bigint")
    assert build(minus, SketchSpec("row_min", 8)).totals.first()["n_tokens"] == -1
    with pytest.raises(Exception, match="take counts back"):
        build(minus, SketchSpec("row_min_cu", 8), ["seq"]).cells.collect()


def test_measures(spark):
    est = spark.createDataFrame([("a", 4, 6.0), ("b", 4, 3.0), ("c", 1, 1.0)], "item string, true_n bigint, est double")
    assert {r["true_n"]: r["mre"] for r in mre(est).collect()} == {4: 0.375, 1: 0.0}
    split = {r["true_n"]: (r["oe"], r["ue"]) for r in mre_split(est).collect()}
    assert split[4] == (0.25, -0.125)  # over plus the size of under is the mean relative error
    top = lambda names: spark.createDataFrame([(x, i + 1) for i, x in enumerate(names)], "item string, rk int")
    assert topk_recall(top("pqrs"), top("pqts"), [4]).first()["recall"] == 0.75
    ranks = spark.createDataFrame([(1, 1), (2, 3), (2, 2), (4, 4)], "a int, b int")
    assert spearman(ranks, "a", "b").first()["rho"] == pytest.approx(0.9486832980505138)


def test_association(spark):
    from pyspark.sql import functions as F

    from pointcount.functions.association import llr, pmi

    row = spark.createDataFrame([(10.0, 20, 30, 100), (6.0, 20, 30, 100), (0.0, 20, 30, 100)], "xy double, x int, y int, n int")
    got = row.select(pmi(*map(F.col, ("xy", "x", "y", "n"))).alias("p"), llr(*map(F.col, ("xy", "x", "y", "n"))).alias("l")).collect()
    assert got[0]["p"] == pytest.approx(0.5108256238) and got[0]["l"] == pytest.approx(4.4733500496)
    assert got[1]["l"] == pytest.approx(0, abs=1e-9) and got[2]["p"] is None
