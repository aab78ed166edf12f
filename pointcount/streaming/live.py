"""Streaming sketches and the operations around them."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming.state import GroupStateTimeout

from ..functions.hashing import addressed
from ..operators.additive import located
from ..operators.estimate import answered, grid_shards, looked_up
from ..operators.sequential import Grid, counters
from ..operators.sketch import Sketch
from ..sources.io import shared_scratch
from ..spec import SketchSpec


def drained(stream: DataFrame, mode: str, keys: list[str] = ()) -> DataFrame:
    """Run a stream over what there is, each trigger's rows to a folder of its own in shared storage, and read them back.

    The result of "complete" is the last trigger's; of "update" the last row of each of ``keys``; of "append" all rows.
    """
    spark, path = stream.sparkSession, shared_scratch(stream.sparkSession, "live")
    run = stream.writeStream.foreachBatch(once_into(f"{path}/out")).outputMode(mode).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start()
    run.awaitTermination()
    if run.exception():
        raise run.exception()
    done = [p["batchId"] for p in map(_progress, run.recentProgress)]
    if not done:
        return spark.createDataFrame([], stream.schema)
    rows = spark.read.schema(T.StructType([*stream.schema.fields, T.StructField("batch", T.IntegerType())])).parquet(f"{path}/out")
    if mode == "complete":
        return rows.where(F.col("batch") == max(done)).drop("batch")
    if mode == "update":
        rest = [c for c in stream.columns if c not in keys]
        last = rows.groupBy(*keys).agg(F.max_by(F.struct(*rest), "batch").alias("x"))
        return last.select(*[F.col(c) if c in keys else F.col(f"x.{c}").alias(c) for c in stream.columns])
    return rows.drop("batch")


def _progress(p) -> dict:
    import json

    return p if isinstance(p, dict) else json.loads(p.json)


def item_stream(events: DataFrame) -> DataFrame:
    item = F.concat_ws(":", F.col("user_id").cast("string"), "event_type")
    return events.select("event_id", "ts", item.alias("item"), F.lit(1).cast("bigint").alias("c"))


def additive_state(items: DataFrame, spec: SketchSpec, by: list = ()) -> DataFrame:
    """The grid as running state: one key for each cell (and window), whatever the stream's length."""
    at = addressed(items, spec).select(*by, "c", F.explode_outer("at").alias("x"))
    cells = at.groupBy(*by, (F.abs("x") - 1).alias("cell")).agg(F.sum(F.col("c") * F.signum("x").cast("bigint")).alias("val"))
    return cells.select(*by, *located(spec), "val")


def windowed_sketch(items: DataFrame, spec: SketchSpec, late: str, length: str, slide: str | None = None) -> DataFrame:
    """A sketch for each event-time window; rows later than ``late`` are dropped by the watermark."""
    window = F.window("ts", length, slide) if slide else F.window("ts", length)
    at = addressed(items.withWatermark("ts", late), spec).select(window.alias("window"), "c", F.explode_outer("at").alias("x"))
    cells = at.groupBy("window", (F.abs("x") - 1).alias("cell")).agg(F.sum(F.col("c") * F.signum("x").cast("bigint")).alias("val"))
    return cells.select("window", *located(spec), "val")


def sessions(events: DataFrame, late: str, gap: str) -> DataFrame:
    """Events of each session of each user."""
    return events.withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap).alias("session")).agg(F.count(F.lit(1)).alias("n"))


def conservative_state(items: DataFrame, spec: SketchSpec) -> DataFrame:
    """An order-dependent sketch as keyed state by shard: rows are folded in arrival order, batches sorted by event id.

    The state of a shard is its non-zero cells and its clock (tokens and closed windows); each trigger emits the cells
    that it changed, zeros included, so what is written follows the updates and not the size of the grid.
    """

    def update(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        before, tokens, windows = np.zeros(counters(spec), np.int64), 0, 0
        if state.exists:
            at, values, tokens, windows = state.get
            before[list(at)] = values
        grid = Grid(spec, before.tolist(), tokens, windows)
        rows = pd.concat(list(frames)).sort_values("event_id")
        for at, c in zip(rows["at"], rows["c"]):
            grid.update([int(i) for i in at], int(c))
        now = np.array(grid.values, np.int64)
        held, moved = np.flatnonzero(now), np.flatnonzero(now != before)
        state.update((held.tolist(), now[held].tolist(), grid.tokens, grid.windows))
        yield pd.DataFrame({"shard": np.full(len(moved), key[0], np.int32), "cell": moved, "val": now[moved]})

    at = addressed(items, spec).select("shard", "event_id", "at", "c")
    out = at.groupBy("shard").applyInPandasWithState(update, "shard int, cell bigint, val bigint", "at array<bigint>, vals array<bigint>, tokens bigint, windows bigint", "update", GroupStateTimeout.NoTimeout)
    return out.select("shard", *located(spec), "val")


def deduplicated(events: DataFrame, late: str) -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def probed(items: DataFrame, sketch: Sketch) -> DataFrame:
    """Estimates of a stream of probes from a stored sketch of the min family, broadcast in blocks of counters."""
    shards = grid_shards(sketch)
    if not shards or sketch.spec.query != "min":
        raise ValueError("a stream probes a min sketch whose grid can be broadcast; save a larger one and join with it")
    rows = looked_up(addressed(items, sketch.spec), sketch, shards)
    return rows.select("event_id", "item", answered([F.col(f"v{k}") for k in range(sketch.spec.d)], [], sketch.spec).cast("bigint").alias("est"))


def interval_join(left: DataFrame, right: DataFrame, late: str, seconds: int) -> DataFrame:
    """Left events with right events of the same user in the ``seconds`` after them, both sides watermarked."""
    a = left.withWatermark("ts", late).select(F.col("event_id").alias("left_id"), F.col("user_id").alias("left_user"), F.col("ts").alias("t0"))
    b = right.withWatermark("ts", late).select(F.col("event_id").alias("right_id"), "user_id", F.col("ts").alias("t1"))
    return a.join(b, F.expr(f"left_user = user_id AND t1 >= t0 AND t1 <= t0 + interval {seconds} seconds")).select("left_id", "right_id")


def once_into(path: str) -> Callable[[DataFrame, int], None]:
    """A sink that writes each batch to its own folder, so a repeated batch replaces itself."""

    def write(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    return write
