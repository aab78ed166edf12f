"""Tables in, sketches and tables out."""

from __future__ import annotations

import tempfile
import uuid
from dataclasses import fields

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators.sketch import Sketch, header
from ..spec import SketchSpec

EVENT_SCHEMA = "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string"
EVENT_PROPS = T.StructType([T.StructField("k", T.LongType())])


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_scratch(spark: SparkSession, name: str = "work") -> str:
    """A new folder that the driver and all executors see, under ``spark.checkpoint.dir``.

    Where that is unset, a temporary folder stands in on a single machine; a cluster must name one.
    """
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors see")
        base = "file://" + tempfile.gettempdir()
    return f"{base.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def written(df: DataFrame, name: str) -> DataFrame:
    """``df`` as a table in the shared folder: cuts the lineage, is computed once and outlives lost executors."""
    path = shared_scratch(df.sparkSession, name)
    df.write.option("compression", "zstd").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def read_files(spark: SparkSession, path: str, kind: str, schema: str) -> DataFrame:
    """Parquet, ORC, JSON, CSV or text (``value string``) with a declared schema: nothing is inferred."""
    reader = spark.read.schema(schema)
    if kind == "csv":
        reader = reader.option("header", True)
    return reader.format(kind).load(path)


def event_stream(spark: SparkSession, sf_dir: str, parts: int = 4) -> DataFrame:
    """``events`` as a file stream of ``parts`` files in the order of their ids, one for each trigger.

    The files are runs of ids, written one after the other, since a file stream goes by the files' times.
    """
    events, path = read_table(spark, sf_dir, "events"), shared_scratch(spark, "events")
    lo, hi = events.agg(F.min("event_id"), F.max("event_id")).first()
    run = F.lit(0) if lo is None else F.floor((F.col("event_id") - lo) * parts / (hi - lo + 1))
    for k in range(parts):
        events.where(F.coalesce(run, F.lit(0)) == k).coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(EVENT_SCHEMA).option("maxFilesPerTrigger", 1).option("pathGlobFilter", "*.parquet").parquet(path)


def rate_items(spark: SparkSession, rows_per_second: int, distinct: int) -> DataFrame:
    """An endless test stream: event_id, ts, item, c with ``distinct`` items."""
    rows = spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()
    return rows.select(F.col("value").alias("event_id"), F.col("timestamp").alias("ts"), F.concat(F.lit("i"), F.col("value") % distinct).alias("item"), F.lit(1).cast("bigint").alias("c"))


def write_sketch(sketch: Sketch, path: str, sketch_id: str, created_from: str) -> None:
    """Cells and clocks as Parquet by sketch and shard, the header as JSON; a rewrite replaces only the sketch's own
    folders."""
    parquet = lambda df, kind: df.withColumn("sketch_id", F.lit(sketch_id)).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("sketch_id").parquet(f"{path}/{kind}")
    parquet(sketch.cells.repartition("shard"), "cells")
    if sketch.clocks is not None:
        parquet(sketch.clocks, "clocks")
    header(sketch, sketch_id, created_from).withColumn("id", F.lit(sketch_id)).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").option("ignoreNullFields", False).partitionBy("id").json(f"{path}/headers")


def read_sketch(spark: SparkSession, path: str, sketch_id: str) -> Sketch:
    """A stored sketch; the header gives its whole spec."""
    h = spark.read.json(f"{path}/headers").where(F.col("id") == sketch_id).first()
    if h is None:
        raise KeyError(sketch_id)
    kept = h.asDict()
    own = SketchSpec(**{f.name: kept.get(f.name) for f in fields(SketchSpec)})
    cells = spark.read.parquet(f"{path}/cells").where(F.col("sketch_id") == sketch_id).select(F.col("shard").cast("int"), F.col("row").cast("int"), "col", "val")
    totals = spark.createDataFrame([(h["n_tokens"], h["n_updates"], h["windows_closed"])], "n_tokens bigint, n_updates bigint, windows_closed bigint")
    ordered = not own.additive and own.layout != "combine"
    clocks = spark.read.parquet(f"{path}/clocks").where(F.col("sketch_id") == sketch_id).select("shard", "tokens", "windows") if ordered else None
    return Sketch(own, cells, totals, clocks)


def save_bucketed(sketch: Sketch, table: str, buckets: int) -> None:
    """Cells as a bucketed table, so that probes can meet them without shuffling the grid."""
    sketch.cells.write.mode("overwrite").bucketBy(buckets, "shard", "row", "col").sortBy("row", "col").saveAsTable(table)
