"""Sketch algebra: combine, append, sizes from errors, inner products, ranges, frequent items, layouts."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import algebra as G
from ..operators.estimate import estimate
from ..operators.exact import exact_counts
from ..plans.planner import choose_layout, query
from ..sources.io import read_table
from ..spec import SketchSpec
from . import text
from .sketches import W, additive_spec, combined_sql, cu_spec
from .streams import event_items, part_stream

CATALOG: dict = {}
GRID = "SELECT row::INTEGER AS row, col, val FROM grid WHERE val <> 0"


def halves(s, d):
    rows = read_table(s, d, "lineitem")
    item = F.col("l_partkey").cast("string").alias("item")
    one = F.lit(1).cast("bigint").alias("c")
    return rows.where("l_orderkey % 2 = 0").select(item, one), rows.where("l_orderkey % 2 = 1").select(item, one)


def combined(s, d, name):
    a, b = halves(s, d)
    spec = additive_spec(name)
    return G.combine(G.build(a, spec), G.build(b, spec)).cells.where("val <> 0").select("row", "col", "val")


for name in ("row_min", "flat_min", "row_signed"):
    CATALOG[f"algebra_combine_{name}"] = (lambda s, d, name=name: combined(s, d, name), f"WITH {text.PART}, {text.grid(additive_spec(name))} {GRID}")


def appended(s, d):
    a, b = halves(s, d)
    return G.append(G.build(a, additive_spec("row_min")), b).cells.where("val <> 0").select("row", "col", "val")


CATALOG["algebra_append"] = (appended, f"WITH {text.PART}, {text.grid(additive_spec('row_min'))} {GRID}")


def appended_cu(s, d, name):
    stream, spec = event_items(s, d), cu_spec(name)
    half = stream.where("event_id < 500")
    return G.append(G.build(half, spec, ["event_id"]), stream.where("event_id >= 500"), ["event_id"]).cells.select("row", "col", "val")


for name in ("row_min", "flat_min", "row_signed_bounded", "decay_linear", "decay_sqrt"):
    CATALOG[f"algebra_append_cu{'' if name == 'row_min' else '_' + name}"] = (lambda s, d, name=name: appended_cu(s, d, name), f"WITH {text.EVENT}, {text.folded(cu_spec(name), 'stream', 'event_id')} {GRID}")
_sized = SketchSpec.from_error("row_min", 0.005, 0.125)
CATALOG["algebra_size_from_error"] = (
    lambda s, d: estimate(G.build(part_stream(s, d), _sized), part_stream(s, d)),
    f"WITH {text.PART}, {text.grid(_sized)}, {text.estimates(_sized)} SELECT item, est FROM est",
)
CATALOG["algebra_planned_query"] = (
    lambda s, d: query(G.build(part_stream(s, d), choose_layout(additive_spec("row_min"), 2000, 8)), part_stream(s, d)),
    f"WITH {text.PART}, {text.grid(additive_spec('row_min'))}, {text.estimates(additive_spec('row_min'))} SELECT item, est FROM est",
)
SUPP = "stream AS (SELECT CAST(l_suppkey AS VARCHAR) AS item, 1::BIGINT AS c FROM lineitem)"


def inner(s, d, name):
    spec = additive_spec(name)
    supp = read_table(s, d, "lineitem").select(F.col("l_suppkey").cast("string").alias("item"), F.lit(1).cast("bigint").alias("c"))
    return G.inner_product(G.build(part_stream(s, d), spec), G.build(supp, spec)).select(F.col("est").cast("bigint").alias("est"))


for name, agg in (("row_min", "min"), ("row_signed", "median")):
    spec = additive_spec(name)
    CATALOG[f"algebra_inner_product_{name}"] = (
        lambda s, d, name=name: inner(s, d, name),
        f"WITH a AS (WITH {text.PART}, {text.grid(spec)} SELECT * FROM grid), b AS (WITH {SUPP}, {text.grid(spec)} SELECT * FROM grid) SELECT {agg}(p)::BIGINT AS est FROM (SELECT row, sum(a.val * b.val) AS p FROM a JOIN b USING (row, col) GROUP BY row)",
    )
LEVELS = 16


def ranged(s, d):
    rows = read_table(s, d, "lineitem").select("l_partkey", F.lit(1).cast("bigint").alias("c"))
    sketch = G.build(G.dyadic_stream(rows, "l_partkey", LEVELS), SketchSpec("row_min", 200_000))
    return G.range_count(sketch, s, 17, 149, LEVELS).select(F.col("est").cast("bigint").alias("est"))


def _range_sql() -> str:
    spec = SketchSpec("row_min", 200_000)
    parts, a, b, out = [], 17, 150, []
    for level in range(LEVELS):
        if a < b and a & 1:
            out.append(f"{level}:{a}")
            a += 1
        if a < b and b & 1:
            b -= 1
            out.append(f"{level}:{b}")
        a, b = a >> 1, b >> 1
    return f"WITH stream AS (SELECT l || ':' || (l_partkey >> l) AS item, 1::BIGINT AS c FROM lineitem, (SELECT unnest(range({LEVELS})) AS l)), {text.grid(spec)}, probes AS (SELECT unnest({out!r}) AS item), ph AS (SELECT item, {text.limbs()} FROM probes), {text.estimates(spec, probes='ph', kept='item')} SELECT sum(est)::BIGINT AS est FROM est"


CATALOG["algebra_range_count"] = (ranged, _range_sql())
CATALOG["algebra_top_items"] = (
    lambda s, d: G.top_items(part_stream(s, d), G.build(part_stream(s, d), additive_spec("row_min")), 50),
    f"WITH {text.PART}, {text.grid(additive_spec('row_min'))}, {text.estimates(additive_spec('row_min'))} SELECT item, est FROM est ORDER BY est DESC, item LIMIT 50",
)
CATALOG["algebra_deletions"] = (
    lambda s, d: G.combine(G.build(part_stream(s, d), additive_spec("row_min")), G.build(halves(s, d)[1].withColumn("c", -F.col("c")), additive_spec("row_min"))).cells.where("val <> 0").select("row", "col", "val"),
    f"WITH stream AS (SELECT CAST(l_partkey AS VARCHAR) AS item, 1::BIGINT AS c FROM lineitem WHERE l_orderkey % 2 = 0), {text.grid(additive_spec('row_min'))} {GRID}",
)


PARTS = (1, 2, 4, 8)


def by_parts(s, d):
    """Error of each method against the number of parts it was folded in; additive error does not move."""
    stream = event_items(s, d)
    exact, out = exact_counts(stream), None
    for parts in PARTS:
        for name in ("row_min", *CU_GRIDS):
            spec = SketchSpec("row_min", 64) if name == "row_min" else cu_spec(name, layout="combine" if parts > 1 else "global", parts=parts)
            est = estimate(G.build(stream, spec, ["event_id"]), exact, keep=("true_n",))
            row = est.agg(F.round(F.avg(F.abs(F.col("est") - F.col("true_n")) / F.col("true_n")) + 1e-9, 6).alias("mre")).select(F.lit(name if name == "row_min" else spec.method).alias("method"), F.lit(parts).alias("parts"), "mre")
            out = row if out is None else out.unionByName(row)
    return out


CU_GRIDS = ("flat_min", "row_signed_bounded", "decay_linear")


def parts_sql() -> str:
    rows = []
    for parts in PARTS:
        for name in ("row_min", *CU_GRIDS):
            if name == "row_min":
                spec = SketchSpec("row_min", 64)
                inner = f"WITH {text.EVENT}, {text.grid(spec)}, {text.estimates(spec)} SELECT true_n, est FROM est"
            else:
                spec = cu_spec(name, layout="combine" if parts > 1 else "global", parts=parts)
                inner = combined_sql(spec).replace("round(est, 6) AS est", "est")
            rows.append(f"SELECT '{spec.method}' AS method, {parts} AS parts, round(avg(abs(est - true_n) / true_n) + 1e-9, 6) AS mre FROM ({inner})")
    return " UNION ALL ".join(rows)


CATALOG["task_distributed_sweep"] = (by_parts, parts_sql())
