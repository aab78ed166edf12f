"""Joins that Spark has no operator for, by composition."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..sources.io import written


def numbered(df: DataFrame, order: list[Column | str], name: str) -> DataFrame:
    """Adds the place ``name`` (from 0) of each row in a whole order, without gathering the rows in one task.

    Rows are dealt by ranges of the order and written; a range's rows are numbered inside it, and the counts of the
    ranges (one number for each) say where it begins.
    """
    parts = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = written(df.repartitionByRange(parts, *order).withColumn("_part", F.spark_partition_id()), "ranges")
    counts = dealt.groupBy("_part").agg(F.count(F.lit(1)).alias("_n"))
    before = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    begins = counts.select("_part", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_begin"))
    place = F.row_number().over(Window.partitionBy("_part").orderBy(*order))
    return dealt.withColumn(name, place).join(begins, "_part").withColumn(name, F.col(name) - 1 + F.col("_begin")).drop("_part", "_begin")


def range_join(events: DataFrame, seconds: int, key: str = "user_id", ts: str = "ts", row: str = "event_id") -> DataFrame:
    """Other rows of the same key within ``seconds``: an equi join on time bins with a residual condition.

    A row goes to its own bin on one side and to three neighbouring bins on the other, so pairs meet once.
    """
    micros = F.unix_micros(F.col(ts).cast("timestamp"))
    width = seconds * 1_000_000
    left = events.select(row, key, micros.alias("t"), F.floor(micros / width).alias("bin"))
    right = events.select(F.col(row).alias("other"), F.col(key).alias("other_key"), micros.alias("u"), F.explode(F.array(*[F.floor(micros / width) + o for o in (-1, 0, 1)])).alias("near"))
    met = left.join(right, (F.col(key) == F.col("other_key")) & (F.col("bin") == F.col("near")))
    return met.where((F.col(row) != F.col("other")) & (F.abs(F.col("t") - F.col("u")) <= width)).select(row, "other")


def as_of(left: DataFrame, right: DataFrame, key: str = "k", ts: str = "ts", value: str = "v") -> DataFrame:
    """Each left row with the latest right value at or before its time: union, then the last value over a window."""
    own = [c for c in left.columns if c not in (key, ts)]
    a = left.select(key, ts, *own, F.lit(None).cast(right.schema[value].dataType).alias(value), F.lit(1).alias("side"))
    b = right.select(key, ts, *[F.lit(None).cast(left.schema[c].dataType).alias(c) for c in own], value, F.lit(0).alias("side"))
    w = Window.partitionBy(key).orderBy(ts, "side", value).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return a.unionByName(b).withColumn(value, F.last(value, ignorenulls=True).over(w)).where("side = 1").drop("side")
