"""Sharding along a Hilbert curve (operator 6), with DataFrame functions only.

Metadata (language, source, size of the text and id) are quantised to ``bits`` bits each; the rows' places on the
Hilbert curve through that grid order them, and runs of the order are cut into shards, so a shard's files cover a
small box in every dimension and readers can prune by any of them. Rows are dealt by ranges of (curve, hash of id), a
tie breaker that also spreads a source which a third of all rows share; row counts of the ranges (one number for each)
turn places inside a range into places in the whole order.

Laws: ``rows`` cuts at equal counts (shards differ by one row at most), ``bytes`` at equal sums of sizes, ``key`` puts
each row by its id and the number of shards alone (rendezvous weights), so one more shard takes rows only into itself;
its rows keep the curve's order inside a shard.

Defined results: null text: no bytes, the checksum of empty text; null language, source or id: quantised as 0; rows
that repeat an id get places of their own, in the order of their checksums; an empty table: no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import saved

BITS, SHARDS, ROW_BYTES = 6, 40, 16


def with_curve(rows: DataFrame, axes: list[str], bits: int, name: str = "curve") -> DataFrame:
    """Replaces unsigned ``bits``-bit coordinates by the place of their point on the Hilbert curve.

    One projection for each (bit plane, axis) turns the coordinates into the curve's own frame, then they are
    Gray-decoded across the axes and their bits interleaved. All steps are bit operations on long columns, which
    Spark compiles into one stage.
    """
    others = [c for c in rows.columns if c not in axes]
    n, first = len(axes), axes[0]
    for plane in range(bits - 1, 0, -1):
        q, low = 1 << plane, (1 << plane) - 1
        for axis in axes:
            head, own = F.col(first), F.col(axis)
            high = own.bitwiseAND(F.lit(q)) != 0
            swap = head.bitwiseXOR(own).bitwiseAND(F.lit(low))
            new = {first: F.when(high, head.bitwiseXOR(F.lit(low))).otherwise(head if axis == first else head.bitwiseXOR(swap))}
            if axis != first:
                new[axis] = F.when(high, own).otherwise(own.bitwiseXOR(swap))
            rows = rows.select(*others, *[new.get(c, F.col(c)).alias(c) for c in axes])
    gray = []
    for axis in axes:
        gray.append(gray[-1].bitwiseXOR(F.col(axis)) if gray else F.col(axis))
    rows = rows.select(*others, *[g.alias(c) for g, c in zip(gray, axes)])
    carry = F.lit(0).cast("long")
    for plane in range(bits - 1, 0, -1):
        carry = carry.bitwiseXOR(F.when(F.col(axes[-1]).bitwiseAND(F.lit(1 << plane)) != 0, F.lit((1 << plane) - 1)).otherwise(F.lit(0)).cast("long"))
    rows = rows.withColumn("_carry", carry).select(*others, *[F.col(c).bitwiseXOR(F.col("_carry")).alias(c) for c in axes])
    place = F.lit(0).cast("long")
    for plane in range(bits):
        for i, axis in enumerate(axes):
            bit = F.shiftright(F.col(axis), plane).bitwiseAND(F.lit(1).cast("long"))
            place = place + F.shiftleft(bit, plane * n + n - 1 - i)
    return rows.select(*others, place.alias(name))


def curve_rows(docs: DataFrame, bits: int = BITS) -> DataFrame:
    """doc_id, size, text_crc32, curve of every document."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    top = F.lit((1 << bits) - 1).cast("long")
    code = lambda c: F.pmod(F.crc32(F.coalesce(F.col(c).cast("string"), F.lit("")).cast("binary")), F.lit(1 << bits))
    size = F.octet_length(text).cast("long")
    has = set(docs.columns)
    axes = [code(c) if c in has else F.lit(0).cast("long") for c in ("lang", "source")]
    axes.append(F.least(top, F.floor(F.log2(size + 1) * (1 << bits) / 32)))
    axes.append(F.coalesce(F.pmod(F.shiftright(F.col("doc_id").cast("long"), 10), F.lit(1 << bits)), F.lit(0)))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), (size + ROW_BYTES).alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"), *[a.cast("long").alias(f"a{i}") for i, a in enumerate(axes)])
    return with_curve(rows, [f"a{i}" for i in range(len(axes))], bits)


def in_order(rows: DataFrame, parts: int) -> DataFrame:
    """Adds ``place`` (from 0) and ``before`` (bytes of earlier rows) in the order of the curve."""
    order = ["curve", "tie", "doc_id", "text_crc32"]
    tied = rows.withColumn("tie", F.xxhash64("doc_id"))
    dealt = saved(tied.repartitionByRange(parts, *order).withColumn("part", F.spark_partition_id()), "curve-ranges")
    totals = dealt.groupBy("part").agg(F.count(F.lit(1)).alias("n"), F.sum("size").alias("b"))  # one row for each range
    earlier = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = totals.select("part", F.coalesce(F.sum("n").over(earlier), F.lit(0)).alias("n0"), F.coalesce(F.sum("b").over(earlier), F.lit(0)).alias("b0"))
    within = Window.partitionBy("part").orderBy(*order)
    ranked = dealt.withColumn("r", F.row_number().over(within)).withColumn("s", F.sum("size").over(within.rowsBetween(Window.unboundedPreceding, Window.currentRow)) - F.col("size"))
    return ranked.join(offsets, "part").select("doc_id", "size", "text_crc32", "curve", "tie", (F.col("r") - 1 + F.col("n0")).alias("place"), (F.col("s") + F.col("b0")).alias("before"))


def rendezvous(doc_id: Column, shards: int) -> Column:
    """The shard whose hash with the id is largest: a new shard wins rows only for itself."""
    weights = F.transform(F.sequence(F.lit(0), F.lit(shards - 1)), lambda s: F.struct(F.xxhash64(F.coalesce(doc_id, F.lit(0)), s).alias("w"), s.alias("s")))
    return F.array_max(weights)["s"].cast("int")


def shard(docs: DataFrame, shards: int = SHARDS, law: str = "rows", bits: int = BITS) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard of every document."""
    spark = docs.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    placed = in_order(curve_rows(docs, bits), parts)
    none = F.lit(None).cast("int")
    if law == "rows":
        total = placed.agg(F.count(F.lit(1)).alias("total"))
        cut = F.expr(f"(place * {shards}) div total")
        rows = placed.crossJoin(F.broadcast(total)).withColumn("shard", cut.cast("int")).withColumn("slot", F.expr(f"place - (shard * total + {shards - 1}) div {shards}"))
        rows = rows.withColumn("grown_shard", none)
    else:
        if law == "bytes":
            total = placed.agg(F.sum("size").alias("total"))
            rows = placed.crossJoin(F.broadcast(total)).withColumn("shard", F.least(F.lit(shards - 1), F.expr(f"cast((before + size div 2) * {shards} div total as int)"))).withColumn("grown_shard", none)
        else:
            rows = placed.withColumn("shard", rendezvous(F.col("doc_id"), shards)).withColumn("grown_shard", rendezvous(F.col("doc_id"), shards + 1))
        cell = F.expr("place div 4096")  # slots from counts by cell, so that no shard is ranked in one task
        counted = rows.withColumn("cell", cell)
        sums = counted.groupBy("shard", "cell").agg(F.count(F.lit(1)).alias("n"))
        offsets = sums.select("shard", "cell", F.coalesce(F.sum("n").over(Window.partitionBy("shard").orderBy("cell").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("n0"))
        rows = counted.withColumn("r", F.row_number().over(Window.partitionBy("shard", "cell").orderBy("place"))).join(offsets, ["shard", "cell"]).withColumn("slot", F.col("r") - 1 + F.col("n0"))
    return rows.select("doc_id", "size", "text_crc32", F.lit(law).alias("law"), "shard", F.col("slot").cast("long").alias("slot"), "grown_shard")
