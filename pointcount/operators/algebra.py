"""Sketch algebra: build, combine, append, inner products, range counts, frequent items."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..spec import SketchSpec
from .additive import build_additive
from .estimate import estimate, median
from .sequential import build_sequential
from .sketch import Sketch


def build(stream: DataFrame, spec: SketchSpec, seq: list[str] = (), table: DataFrame | None = None) -> Sketch:
    """A sketch of a stream of (item, c); order-dependent methods need the sequence columns ``seq``."""
    if spec.additive:
        return build_additive(stream, spec, table)
    if not seq:
        raise ValueError("an order-dependent sketch needs sequence columns")
    return build_sequential(stream, spec, list(seq), table)


def combine(*sketches: Sketch) -> Sketch:
    """Entry-wise sum of sketches of the same size and hashes."""
    first = sketches[0]
    for s in sketches[1:]:
        if not first.spec.same_cells(s.spec):
            raise ValueError("sketches of different sizes or hashes cannot be combined")
    cells = reduce(DataFrame.unionByName, [s.cells for s in sketches]).groupBy("shard", "row", "col").agg(F.sum("val").alias("val"))
    return Sketch(first.spec, cells, _summed(*[s.totals for s in sketches]))


def append(sketch: Sketch, stream: DataFrame, seq: list[str] = ()) -> Sketch:
    """The sketch after more of the stream.

    Additive sketches add, and so do those combined from parts: the new stream is one more set of parts. The others go
    on from their cells and clocks, so a decaying sketch keeps its place in the window.
    """
    spec = sketch.spec
    if spec.additive or spec.layout == "combine":
        return combine(sketch, build(stream, spec, seq))
    if spec.update.startswith("decay") and sketch.clocks is None:
        raise ValueError("a decaying sketch goes on only with its clocks")
    more = build_sequential(stream, spec, list(seq), start=sketch if sketch.clocks is not None else _unclocked(sketch))
    return Sketch(spec, more.cells, _summed(sketch.totals, more.totals, windows=False), more.clocks)


def _unclocked(sketch: Sketch) -> Sketch:
    return Sketch(sketch.spec, sketch.cells, sketch.totals, sketch.cells.limit(0).select("shard", F.col("val").alias("tokens"), F.col("val").alias("windows")))


def _summed(*totals: DataFrame, windows: bool = True) -> DataFrame:
    """Totals of several builds; clocks that went on already count all windows, so the last build's number holds."""
    rows = reduce(DataFrame.unionByName, [t.withColumn("_k", F.lit(k)) for k, t in enumerate(totals)])
    closed = F.sum("windows_closed") if windows else F.max_by("windows_closed", "_k")
    tokens = F.sum("n_tokens") if windows else F.max_by("n_tokens", "_k")
    return rows.agg(tokens.alias("n_tokens"), F.sum("n_updates").alias("n_updates"), closed.alias("windows_closed"))


def inner_product(a: Sketch, b: Sketch) -> DataFrame:
    """Estimated inner product of two streams' counts: one row, ``est``."""
    if not a.spec.same_cells(b.spec):
        raise ValueError("sketches of different sizes or hashes have no inner product")
    rows = a.cells.join(b.cells.withColumnRenamed("val", "other"), ["shard", "row", "col"]).groupBy("row").agg(F.sum(F.col("val") * F.col("other")).alias("p"))
    if a.spec.signed:
        return rows.agg(F.collect_list("p").alias("v")).select(median(F.col("v")).alias("est"))
    return rows.agg(F.min("p").cast("double").alias("est"))


def dyadic_stream(stream: DataFrame, key: str, levels: int) -> DataFrame:
    """Items of all dyadic intervals that hold an integer key: ``level:number``."""
    own = F.explode(F.array(*[F.struct(F.lit(i).alias("l"), F.shiftright(F.col(key), i).alias("k")) for i in range(levels)]))
    return stream.select("c", own.alias("x")).select(F.concat_ws(":", "x.l", "x.k").alias("item"), "c")


def range_count(sketch: Sketch, spark, lo: int, hi: int, levels: int) -> DataFrame:
    """Estimated count of keys in [lo, hi] from a sketch of the dyadic stream: one row, ``est``."""
    parts, a, b = [], lo, hi + 1
    for level in range(levels):
        last = level == levels - 1
        while a < b and (a & 1 or last):
            parts.append(f"{level}:{a}")
            a += 1
        while a < b and (b & 1):
            b -= 1
            parts.append(f"{level}:{b}")
        a, b = a >> 1, b >> 1
    probes = spark.createDataFrame([(p,) for p in parts], "item string")
    return estimate(sketch, probes).agg(F.sum("est").alias("est"))


def top_items(stream: DataFrame, sketch: Sketch, k: int) -> DataFrame:
    """The ``k`` items of largest estimate, found in a second pass."""
    return estimate(sketch, stream).orderBy(F.desc("est"), "item").limit(k)
