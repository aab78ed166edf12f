"""Choice of size, layout and probe strategy from the sizes of streams and sketches."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.estimate import MAX_BROADCAST, estimate, few
from ..operators.sketch import Sketch
from ..spec import SketchSpec

GRID_BYTES = 256 << 20  # of one worker's grid
BROADCAST_ROWS = MAX_BROADCAST
SPLIT_BYTES = 32 << 20  # of a scan task
KERNEL_BYTES = 40  # of a counter in the kernel: a list slot and an integer


#: Counters for each distinct item, or for each token, of the reference's error study.
SCALES = {"types": 0.6, "tokens": 1 / 9.7}


def choose_layout(spec: SketchSpec, distinct_items: int, cores: int) -> SketchSpec:
    """Additive sketches stay global, and sum by item first where there are fewer items than cells that tasks would send.
    Others are combined from parts only while all parts' cells are fewer than the stream's distinct items and a grid fits
    a worker; beyond that items are sharded, each shard's grid within bounds."""
    cells = spec.w * spec.d
    if spec.additive:
        return replace(spec, layout="global", parts=1, update_mode="type" if distinct_items < cores * cells else "token")
    if cores <= 1:
        return replace(spec, layout="global", parts=1)
    fits = cells * KERNEL_BYTES <= GRID_BYTES
    if fits and cores * cells < distinct_items:
        return replace(spec, layout="combine", parts=cores)
    return replace(spec, layout="sharded", parts=min(spec.w, max(cores, -(-cells * KERNEL_BYTES // GRID_BYTES))))


def spread(df: DataFrame) -> DataFrame:
    """A small input dealt to all cores, since it lies in fewer files than there are cores; a large one as it is."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return df.repartition(cores) if size < cores * SPLIT_BYTES else df


def profile(stream: DataFrame) -> dict[str, int]:
    """Tokens, types and chunks of a stream, the statistics that sizes follow; types are summed over chunks."""
    own = ["chunk"] if "chunk" in stream.columns else []
    per = stream.where("item is not null").groupBy(*own, "item").agg(F.sum("c").alias("n"))
    row = per.agg(F.sum("n").alias("tokens"), F.count(F.lit(1)).alias("types"), *[F.countDistinct(c).alias("chunks") for c in own]).first()
    return {"tokens": row["tokens"] or 0, "types": row["types"], "chunks": max(1, row["chunks"]) if own else 1}


def sized(method: str, seen: dict[str, int], scale: str, ratio: float | None = None, d: int = 3, **rest) -> SketchSpec:
    """A spec of ``ratio`` counters for each type or token (``scale``) of a chunk's stream, in shards of fixed width."""
    ratio = SCALES[scale] if ratio is None else ratio
    return SketchSpec.blocks(method, ratio * seen[scale] / seen["chunks"], d, **rest)


def choose_strategy(sketch: Sketch, probes: DataFrame) -> str:
    """Probes are broadcast while few, counted up to the bound only; otherwise both sides are shuffled."""
    if sketch.spec.layout != "sharded" and sketch.spec.w * sketch.spec.d <= BROADCAST_ROWS // 8:
        return "broadcast_sketch"
    return "broadcast_probes" if few(probes.select("item"), BROADCAST_ROWS // sketch.spec.d) else "shuffle"


def query(sketch: Sketch, probes: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
    """Estimates by the strategy that the sizes call for."""
    return estimate(sketch, probes, choose_strategy(sketch, probes), keep=keep)
