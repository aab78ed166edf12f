"""Additive sketches: plain sums by cell, which Spark plans as partial and final aggregation."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import FINGERPRINT, addressed, with_fingerprint
from ..spec import SketchSpec
from .sketch import Sketch


def build_additive(stream: DataFrame, spec: SketchSpec, table: DataFrame | None = None) -> Sketch:
    """Cells of the stream (item, c). Exact under any partitioning; negative counts delete.

    With ``update_mode`` "type" counts are summed by fingerprint first, so a repeated item makes its cells once and what
    is shuffled is eight bytes a fingerprint and its count; else each task sums its own cells, at most ``d * w`` of them.
    """
    own = [x for x in ("chunk",) if x in stream.columns]
    rows = stream.where("item is not null and c is not null").select(*own, "item", F.col("c").cast("bigint").alias("c"))
    totals = rows.agg(F.coalesce(F.sum("c"), F.lit(0)).alias("n_tokens"), F.count(F.lit(1)).alias("n_updates")).withColumn("windows_closed", F.lit(0).cast("bigint"))
    hashed = with_fingerprint(rows, spec)
    if spec.hash_family != "table":
        hashed = hashed.select(*own, FINGERPRINT, "c")  # the item goes no further
        if spec.update_mode == "type":
            hashed = hashed.groupBy(*own, FINGERPRINT).agg(F.sum("c").alias("c"))
    at = addressed(hashed, spec, table).select("shard", "c", F.explode_outer("at").alias("x"))  # inner would make the cells twice, see ``streams``
    value = F.col("c") * F.signum("x").cast("bigint") if spec.signed else F.col("c")
    cells = at.groupBy("shard", (F.abs("x") - 1).alias("cell")).agg(F.sum(value).alias("val"))
    return Sketch(spec, cells.select("shard", *located(spec), "val"), totals)


def located(spec: SketchSpec, cell: str = "cell") -> list[F.Column]:
    """Row and column of a cell number."""
    if spec.family == "flat":
        return [F.lit(0).cast("int").alias("row"), F.col(cell).alias("col")]
    return [F.expr(f"cast({cell} div {spec.width} as int)").alias("row"), F.expr(f"{cell} % {spec.width}L").alias("col")]
