"""A built sketch: its spec, its non-zero cells, its totals, and for order-dependent ones the clock of each shard."""

from __future__ import annotations

from dataclasses import asdict, dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..spec import COUNTER_BYTES, SketchSpec

CELLS = "shard int, row int, col bigint, val bigint"
CLOCKS = "shard int, tokens bigint, windows bigint"
TOTALS = "n_tokens bigint, n_updates bigint, windows_closed bigint"


@dataclass(frozen=True)
class Sketch:
    spec: SketchSpec
    cells: DataFrame  # shard, row, col, val
    totals: DataFrame  # one row: n_tokens, n_updates, windows_closed
    clocks: DataFrame | None = None  # shard, tokens, windows: where each shard's fold stands

    def answering(self, method: str, **changes) -> Sketch:
        """The same cells queried by another method that shares them."""
        spec = self.spec.of(method, **changes)
        if spec.grid != self.spec.grid:
            raise ValueError(f"{method} does not query the cells of {self.spec.method}")
        return Sketch(spec, self.cells, self.totals, self.clocks)


def describe(sketch: Sketch) -> DataFrame:
    """Occupied cells, sum and largest value of every row of every shard."""
    return sketch.cells.groupBy("shard", "row").agg(F.count_if(F.col("val") != 0).alias("occupied"), F.sum("val").alias("row_sum"), F.max("val").alias("largest"))


def header(sketch: Sketch, sketch_id: str, created_from: str) -> DataFrame:
    """One row with every field of the spec (null where unset) and the totals, enough to read the sketch again."""
    kinds = {"cap_with_min": "boolean", "window_items": "bigint"}
    own = [F.lit(v).cast(kinds[k]).alias(k) if k in kinds else F.lit(v).alias(k) for k, v in asdict(sketch.spec).items()]
    return sketch.totals.select(F.lit(sketch_id).alias("sketch_id"), *own, "n_tokens", "n_updates", "windows_closed", F.lit(created_from).alias("created_from"))


def space_bytes(spec: SketchSpec) -> int:
    return spec.w * spec.d * COUNTER_BYTES
