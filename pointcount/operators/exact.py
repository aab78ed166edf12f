"""Exact counts, the baseline of every measure, and Spark's own frequency sketch as an outside yardstick."""

from __future__ import annotations

import struct

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def exact_counts(stream: DataFrame) -> DataFrame:
    """item, true_n."""
    return stream.groupBy("item").agg(F.sum("c").alias("true_n"))


def exact_counts_for(stream: DataFrame, probes: DataFrame, most_broadcast: int = 1_000_000) -> DataFrame:
    """Counts of the probed items only; unseen probes get 0. Few probes thin the stream before it is shuffled."""
    items = probes.select("item").distinct()
    side = F.broadcast(items) if items.limit(most_broadcast + 1).count() <= most_broadcast else items
    seen = exact_counts(stream.join(side, "item", "left_semi"))
    return items.join(seen, "item", "left").select("item", F.coalesce("true_n", F.lit(0)).cast("bigint").alias("true_n"))


def builtin_estimates(stream: DataFrame, probes: DataFrame, eps: float, confidence: float, seed: int) -> DataFrame:
    """item, est of integer items from Spark's own sketch aggregate (``eps`` and ``confidence`` bound its size).

    Its binary form is a header (version, total, depth, width), a multiplier for each row and the counters; a row's
    column is the item times the multiplier, folded modulo 2**31 - 1. The counters go to the probes as one array a row.
    """
    data = bytes(stream.agg(F.count_min_sketch("item", F.lit(eps), F.lit(confidence), F.lit(seed)).alias("s")).first()["s"])
    _, _, depth, width = struct.unpack_from(">iqii", data)
    numbers = struct.unpack_from(f">{depth + depth * width}q", data, struct.calcsize(">iqii"))
    spark = stream.sparkSession
    out = probes.select("item").distinct()
    found = []
    for k in range(depth):
        product = F.col("item") * F.lit(numbers[k])
        folded = (product + F.shiftright(product, 32)).bitwiseAND(F.lit((1 << 31) - 1))
        one = spark.createDataFrame([(list(numbers[depth + k * width : depth + (k + 1) * width]),)], f"c{k} array<bigint>")
        out = out.crossJoin(F.broadcast(one))  # one row of ``width`` counters
        found.append(F.element_at(f"c{k}", (folded % width + 1).cast("int")))
    return out.select("item", F.least(*found).alias("est") if depth > 1 else found[0].alias("est"))
