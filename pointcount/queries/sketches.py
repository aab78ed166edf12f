"""The ten sketches: grids, estimates by each strategy, update modes and layouts."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators.algebra import build
from ..operators.estimate import STRATEGIES, estimate
from ..operators.exact import exact_counts
from ..operators.sketch import describe
from ..spec import SketchSpec
from . import text
from .streams import event_items, part_items, part_stream

CATALOG: dict = {}
W, SMALL = 500, 64
ADDITIVE = {"row_min": {}, "flat_min": {}, "row_denoised": {}, "row_denoised_uncapped": {"cap_with_min": False}, "row_signed": {}}


def additive_spec(name: str) -> SketchSpec:
    return SketchSpec(name.removesuffix("_uncapped"), W, 3, 1, **ADDITIVE[name])


def with_truth(s, d, spec, strategy="shuffle"):
    """item, true_n, est over the part keys of line items."""
    stream = part_stream(s, d)
    exact = exact_counts(stream)
    sketch = build(stream, spec.of(spec.grid)).answering(spec.method, cap_with_min=spec.cap_with_min)
    return estimate(sketch, exact, strategy, keep=("true_n",)).select("item", "true_n", F.round("est", 6).alias("est"))


EST = "SELECT item, true_n, round(est, 6) AS est FROM est"
for name in ("row_min", "flat_min", "row_signed"):
    spec = additive_spec(name)
    CATALOG[f"sketch_{name}"] = (
        lambda s, d, spec=spec: build(part_stream(s, d), spec).cells.where("val <> 0").select("row", "col", "val"),
        f"WITH {text.PART}, {text.grid(spec)} SELECT row::INTEGER AS row, col, val FROM grid WHERE val <> 0",
    )
    CATALOG[f"sketch_describe_{name}"] = (
        lambda s, d, spec=spec: describe(build(part_stream(s, d), spec)).drop("shard"),
        f"WITH {text.PART}, {text.grid(spec)} SELECT row::INTEGER AS row, count(*) FILTER (WHERE val <> 0) AS occupied, sum(val)::BIGINT AS row_sum, max(val) AS largest FROM grid GROUP BY row",
    )
for name in ADDITIVE:
    spec = additive_spec(name)
    for strategy in STRATEGIES:
        short = "" if strategy == "shuffle" else f"_{strategy}"
        CATALOG[f"est_{name}{short}"] = (
            lambda s, d, spec=spec, strategy=strategy: with_truth(s, d, spec, strategy),
            f"WITH {text.PART}, {text.grid(spec)}, {text.estimates(spec)} {EST}",
        )
CATALOG["est_unseen"] = (
    lambda s, d: estimate(build(part_stream(s, d), additive_spec("row_min")), part_items(s, d).select(F.concat(F.lit("x"), "item").alias("item"))),
    f"WITH {text.PART}, {text.grid(additive_spec('row_min'))}, probes AS (SELECT 'x' || p_partkey AS item FROM part), unseen AS (SELECT item, {text.limbs()} FROM probes), {text.estimates(additive_spec('row_min'), probes='unseen', kept='item')} SELECT item, est FROM est",
)
CATALOG["est_even_depth"] = (
    lambda s, d: with_truth(s, d, SketchSpec("row_signed", W, 4, 2)),
    f"WITH {text.PART}, {text.grid(SketchSpec('row_signed', W, 4, 2))}, {text.estimates(SketchSpec('row_signed', W, 4, 2))} {EST}",
)


def fast_hash_bounds(s, d):
    """Totals that hold for any hash family: every row sums to the stream, and no estimate is below the truth."""
    spec = SketchSpec("row_min", W, 3, 1, hash_family="xx64")
    rows = describe(build(part_stream(s, d), spec)).agg(F.min("row_sum").alias("least_sum"), F.max("row_sum").alias("largest_sum"), F.count(F.lit(1)).alias("rows"))
    below = with_truth(s, d, spec).agg(F.count_if(F.col("est") < F.col("true_n")).alias("below"), F.count(F.lit(1)).alias("items"))
    return rows.crossJoin(F.broadcast(below))  # one row each


CATALOG["sketch_fast_hash"] = (fast_hash_bounds, f"WITH {text.PART} SELECT count(*) AS least_sum, count(*) AS largest_sum, 3::BIGINT AS rows, 0::BIGINT AS below, count(DISTINCT item) AS items FROM stream")

CU = {
    "row_min": {"method": "row_min_cu"},
    "flat_min": {"method": "flat_min_cu"},
    "row_denoised": {"method": "row_denoised_cu"},
    "row_denoised_capped": {"method": "row_denoised_cu", "cap_with_min": True},
    "row_signed_jump": {"method": "row_signed_cu", "signed_rule": "jump"},
    "row_signed_bounded": {"method": "row_signed_cu", "signed_rule": "bounded"},
    "decay_linear": {"method": "decay_linear_cu"},
    "decay_sqrt": {"method": "decay_sqrt_cu"},
}


def cu_spec(name: str, **rest) -> SketchSpec:
    return SketchSpec(w=SMALL, d=3, seed=1, **CU[name], **rest)


def cu_estimates(s, d, spec, seq=("event_id",), epoch=None):
    stream = event_items(s, d)
    if epoch:
        stream = stream.withColumn("epoch", F.expr(epoch))
    exact = exact_counts(stream)
    built = build(stream, spec.of(spec.grid, cap_with_min=None), list(seq)).answering(spec.method, cap_with_min=spec.cap_with_min)
    return estimate(built, exact, keep=("true_n",)).select("item", "true_n", F.round("est", 6).alias("est"))


def cu_sql(spec: SketchSpec, source: str = "stream", order: str = "event_id") -> str:
    return f"WITH {text.EVENT}, presummed AS (SELECT item, sum(c)::BIGINT AS c, min(event_id) AS event_id FROM stream GROUP BY item), epochs AS (SELECT item, sum(c)::BIGINT AS c, event_id // 1000 AS epoch, min(event_id) AS event_id FROM stream GROUP BY item, epoch), {text.folded(spec, source, order)}, counts AS (SELECT item, sum(c)::BIGINT AS true_n FROM stream GROUP BY item), {text.fold_estimates(spec, 'counts', 'item, true_n')} {EST}"


for name in CU:
    spec = cu_spec(name)
    CATALOG[f"cu_{name}"] = (lambda s, d, spec=spec: cu_estimates(s, d, spec), cu_sql(spec))
CATALOG["cu_row_min_type"] = (lambda s, d: cu_estimates(s, d, cu_spec("row_min", update_mode="type")), cu_sql(cu_spec("row_min"), "presummed"))
CATALOG["cu_row_min_epoch"] = (lambda s, d: cu_estimates(s, d, cu_spec("row_min", update_mode="epoch"), epoch="event_id div 1000"), cu_sql(cu_spec("row_min"), "epochs", "epoch, event_id"))


def combined_sql(spec: SketchSpec) -> str:
    """Each part folded on its own (the shard of an update is the part of its event), grids added."""
    part = spec.of(spec.grid, layout="global", parts=1, cap_with_min=None)
    folds = text.folds(part, "stream", "event_id", f"event_id % {spec.parts}")
    row = "0" if spec.family == "flat" else f"(i - 1) // {spec.width}"
    grid = f"grid AS (SELECT {row} AS row, (i - 1) % {spec.width} AS col, sum(val)::BIGINT AS val FROM (SELECT unnest(g) AS val, unnest(range(1, len(g) + 1)) AS i FROM folds) GROUP BY ALL)"
    return f"WITH {text.EVENT}, sized AS (SELECT 1::BIGINT AS parts), {folds}, {grid}, counts AS (SELECT item, sum(c)::BIGINT AS true_n FROM stream GROUP BY item), hashed AS (SELECT *, {text.limbs()} FROM counts), {text.estimates(spec)} {EST}"


for name in CU:
    for layout in ("combine", "sharded"):
        spec = cu_spec(name, layout=layout, parts=4)
        sql = combined_sql(spec) if layout == "combine" else cu_sql(spec)
        CATALOG[f"cu_{name}_{layout}"] = (lambda s, d, spec=spec: cu_estimates(s, d, spec), sql)
