"""The hand-worked stream of thirteen tokens, with cells given instead of hashed."""

import pytest

from pointcount.operators.algebra import build, combine
from pointcount.operators.estimate import STRATEGIES, estimate
from pointcount.spec import SketchSpec

STREAM = "a a a a a b b a c e e e b".split()
CELLS = {"a": (0, 1, 3), "b": (0, 2, 0), "c": (1, 1, 3), "e": (2, 2, 1)}
SIGNS = {"a": (1, -1, 1), "b": (-1, 1, 1), "c": (1, -1, -1), "e": (-1, 1, 1)}
EXPECTED = {
    ("row_min", ()): {"a": 7, "b": 3, "c": 1, "e": 3},
    ("row_denoised", ()): {"a": 5, "b": 3, "c": 1, "e": -1 / 3},
    ("row_denoised", (("cap_with_min", False),)): {"a": 5, "b": 11 / 3, "c": 5, "e": -1 / 3},
    ("row_signed", ()): {"a": 5, "b": 3, "c": 1, "e": 3},
    ("row_min_cu", ()): {"a": 6, "b": 3, "c": 1, "e": 3},
    ("row_denoised_cu", ()): {"a": 14 / 3, "b": 1, "c": 4, "e": 2 / 3},
    ("row_denoised_cu", (("cap_with_min", True),)): {"a": 14 / 3, "b": 1, "c": 1, "e": 2 / 3},
    ("row_signed_cu", (("signed_rule", "jump"),)): {"a": -1, "b": 3, "c": 1, "e": 3},
    ("row_signed_cu", (("signed_rule", "bounded"),)): {"a": 5, "b": 3, "c": 1, "e": 3},
    ("decay_linear_cu", ()): {"a": 6, "b": 3, "c": 0, "e": 3},
    ("decay_sqrt_cu", ()): {"a": 6, "b": 3, "c": 0, "e": 3},
}


def table(spark, flat=False):
    rows = [(x, 0 if flat else k, 4 * k + CELLS[x][k] if flat else CELLS[x][k], SIGNS[x][k]) for x in CELLS for k in range(3)]
    return spark.createDataFrame(rows, "item string, row int, col bigint, sign int")


def stream(spark, tokens=STREAM, first=0):
    return spark.createDataFrame([(x, 1, first + i) for i, x in enumerate(tokens)], "item string, c bigint, seq bigint")


def found(spark, sketch, flat=False, strategy="shuffle"):
    probes = spark.createDataFrame([(x,) for x in CELLS], "item string")
    return {r["item"]: r["est"] for r in estimate(sketch, probes, strategy, table(spark, flat)).collect()}


@pytest.mark.parametrize("case", EXPECTED, ids=str)
def test_each_method(spark, case):
    method, options = case
    spec = SketchSpec(method, 4, 3, hash_family="table", **dict(options))
    sketch = build(stream(spark), spec.of(spec.grid, cap_with_min=None), ["seq"], table(spark)).answering(method, cap_with_min=spec.cap_with_min)
    assert found(spark, sketch) == pytest.approx(EXPECTED[case])


def test_flat_and_strategies(spark):
    for method, a in (("flat_min", 7), ("flat_min_cu", 6)):
        sketch = build(stream(spark), SketchSpec(method, 4, 3, hash_family="table"), ["seq"], table(spark, True))
        assert found(spark, sketch, True) == {"a": a, "b": 3, "c": 1, "e": 3}
    sketch = build(stream(spark), SketchSpec("row_min", 4, 3, hash_family="table"), (), table(spark))
    for strategy in STRATEGIES:
        assert found(spark, sketch, strategy=strategy) == EXPECTED["row_min", ()]


def test_two_parts(spark):
    spec = SketchSpec("row_min_cu", 4, 3, hash_family="table")
    a = build(stream(spark, STREAM[:6]), spec, ["seq"], table(spark))
    b = build(stream(spark, STREAM[6:], 6), spec, ["seq"], table(spark))
    both = combine(a, b)
    assert {(r["row"], r["col"]): r["val"] for r in both.cells.collect()} == {(0, 0): 7, (0, 1): 1, (0, 2): 3, (1, 1): 6, (1, 2): 4, (2, 0): 3, (2, 1): 3, (2, 3): 6}
    assert both.totals.first()["n_tokens"] == 13


def test_decays_part_at_the_third_window(spark):
    own = spark.createDataFrame([("x", 0, 0, 1), ("y", 0, 1, 1)], "item string, row int, col bigint, sign int")
    probes = spark.createDataFrame([("x",), ("y",)], "item string")
    for method, y in (("decay_linear_cu", 2), ("decay_sqrt_cu", 3)):
        sketch = build(stream(spark, "x y y y y y".split()), SketchSpec(method, 2, 1, hash_family="table"), ["seq"], own)
        assert {r["item"]: r["est"] for r in estimate(sketch, probes, table=own).collect()} == {"x": 0, "y": y}
        assert sketch.totals.first()["windows_closed"] == 3


def test_bad_specs(spark):
    for bad in (dict(method="row_denoised", w=1), dict(method="row_signed_cu", w=4, d=2), dict(method="nothing", w=4), dict(method="row_min", w=0)):
        with pytest.raises(ValueError):
            SketchSpec(**bad)
    with pytest.raises(ValueError):
        combine(build(stream(spark), SketchSpec("row_min", 4)), build(stream(spark), SketchSpec("row_min", 5)))
    assert (SketchSpec.from_error("row_min", 0.01, 0.125).w, SketchSpec.from_error("row_signed", 0.1, 0.5).d) == (200, 3)
