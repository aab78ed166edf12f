"""Point queries: probes meet cells, then the method's query rule.

Three strategies: ``broadcast_probes`` (few probes: their cells go to the sketch), ``broadcast_sketch`` (a small grid
goes to the probes in blocks of counters, each read by position) and ``shuffle`` (both sides large). What is broadcast is
counted first; beyond ``max_broadcast`` rows, or counters, the sides are shuffled instead.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import addressed
from ..spec import SketchSpec
from .sequential import counters
from .sketch import Sketch

STRATEGIES = ("broadcast_probes", "broadcast_sketch", "shuffle")
MAX_BROADCAST = 2_000_000  # rows of probe cells, or counters of a grid
BLOCK = 1024  # counters in a block of a broadcast grid


def median(values: Column) -> Column:
    """Median of an array; the mean of the middle two if their number is even."""
    ranked, n = F.sort_array(values), F.size(values)
    low, high = F.element_at(ranked, ((n + 1) / 2).cast("int")), F.element_at(ranked, (n / 2).cast("int") + 1)
    return (low.cast("double") + high.cast("double")) / 2


def row_sums(sketch: Sketch) -> DataFrame:
    """Sum of each row of each shard; the stream's count for additive sketches."""
    return sketch.cells.groupBy("shard", "row").agg(F.sum("val").alias("row_sum"))


def answered(cells: list[Column], sums: list[Column], spec: SketchSpec) -> Column:
    """The query rule over the item's sign-restored cells and, for noise removal, the sums of their rows."""
    least = F.least(*cells).cast("double") if len(cells) > 1 else cells[0].cast("double")
    if spec.query == "min":
        return least
    if spec.query == "signed":
        return median(F.array(*cells))
    rest = F.lit(float(spec.width - 1))
    cleaned = median(F.array(*[v.cast("double") - (s - v).cast("double") / rest for v, s in zip(cells, sums)]))
    return F.least(cleaned, least) if spec.capped else cleaned


def few(df: DataFrame, most: int) -> bool:
    """Whether ``df`` has at most ``most`` rows; counts no further than that."""
    return df.limit(most + 1).count() <= most


def estimate(sketch: Sketch, probes: DataFrame, strategy: str = "shuffle", table: DataFrame | None = None, keep: tuple[str, ...] = (), max_broadcast: int = MAX_BROADCAST) -> DataFrame:
    """``est`` of each distinct item of ``probes``; items never seen get what their cells hold.

    Probes with a ``chunk`` column ask that chunk's sketch. With ``keep`` the probes are distinct already and those
    columns of theirs stay in the result, so nothing has to be joined back.
    """
    spec, own = sketch.spec, [x for x in ("chunk",) if x in probes.columns]
    if strategy not in STRATEGIES:
        raise ValueError(f"strategy is one of {STRATEGIES}")
    items = probes.where("item is not null").select("item", *own, *keep)
    out = ["item", *own, *keep]
    items = addressed(items if keep else items.distinct(), spec, table)
    if strategy == "broadcast_sketch" and (shards := grid_shards(sketch, max_broadcast)):
        return _blocks(sketch, items, out, shards)
    each = items.select(*out, "shard", F.posexplode_outer("at").alias("k", "x"))
    each = each.select(*out, "shard", "k", F.signum("x").cast("bigint").alias("sign"), (F.abs("x") - 1).alias("cell"))
    number = F.lit(0).cast("bigint") if spec.family == "flat" else F.col("row") * F.lit(spec.width).cast("bigint")
    grid = sketch.cells.select("shard", (number + F.col("col")).alias("cell"), "val")
    if strategy == "broadcast_probes" and few(each, max_broadcast):
        # An inner join keeps the grid in place, then a left join restores empty cells; both sides are counted above.
        asked = each.select("shard", "cell").distinct()
        found = each.join(F.broadcast(grid.join(F.broadcast(asked), ["shard", "cell"])), ["shard", "cell"], "left")
    else:
        found = each.join(grid, ["shard", "cell"], "left")
    value = F.coalesce("val", F.lit(0)) * F.col("sign")
    if spec.query == "min":
        return found.groupBy(*out, "shard").agg(F.min(value).cast("double").alias("est")).drop("shard")
    got = found.groupBy(*out, "shard").agg(*[F.max(F.when(F.col("k") == k, value)).alias(f"v{k}") for k in range(spec.d)])
    cells = [F.col(f"v{k}") for k in range(spec.d)]
    if spec.query != "denoised":
        return got.select(*out, answered(cells, [], spec).alias("est"))
    both = got.join(_sums(sketch), "shard", "left")
    return both.select(*out, answered(cells, _sum_columns(spec), spec).alias("est"))


def _sums(sketch: Sketch) -> DataFrame:
    """shard, and the sums of its rows as columns s0, s1, ...: a row for each shard. Spark picks the join by its size."""
    sums = [F.coalesce(F.sum(F.when(F.col("row") == k, F.col("val"))), F.lit(0)).alias(f"s{k}") for k in range(sketch.spec.d)]
    return sketch.cells.groupBy("shard").agg(*sums)


def _sum_columns(spec: SketchSpec) -> list[Column]:
    return [F.coalesce(F.col(f"s{k}"), F.lit(0)) for k in range(spec.d)]


def grid_shards(sketch: Sketch, max_broadcast: int = MAX_BROADCAST) -> int:
    """Number of shards of a grid that may be broadcast, 0 if it has more than ``max_broadcast`` counters."""
    size = counters(sketch.spec)
    if size > max_broadcast:
        return 0
    if sketch.spec.layout == "sharded" and sketch.spec.parts * size > max_broadcast:
        return 0
    last = sketch.cells.agg(F.max("shard")).first()[0]
    shards = 1 if last is None else last + 1
    return shards if shards * size <= max_broadcast else 0


def blocks(sketch: Sketch, shards: int) -> DataFrame:
    """(block, vals): every counter of the grid, ``BLOCK`` to a row, in order of shard and cell number."""
    spec, size = sketch.spec, counters(sketch.spec)
    number = F.lit(0).cast("bigint") if spec.family == "flat" else F.col("row") * F.lit(spec.width).cast("bigint")
    known = sketch.cells.select((F.col("shard") * F.lit(size).cast("bigint") + number + F.col("col")).alias("id"), "val")
    whole = sketch.cells.sparkSession.range(shards * size).join(known, "id", "left").select("id", F.coalesce("val", F.lit(0)).alias("val"))
    rows = whole.groupBy(F.expr(f"id div {BLOCK}").alias("block")).agg(F.array_sort(F.collect_list(F.struct("id", "val"))).alias("v"))
    return rows.select("block", F.transform("v", lambda x: x["val"]).alias("vals"))


def looked_up(items: DataFrame, sketch: Sketch, shards: int) -> DataFrame:
    """Adds v0, v1, ...: the sign-restored cells of ``items`` (with shard and at), from broadcast blocks."""
    spec, size = sketch.spec, counters(sketch.spec)
    packed = F.broadcast(blocks(sketch, shards))  # its size is checked by ``grid_shards``
    rows = items
    for k in range(spec.d):
        x = F.try_element_at("at", F.lit(k + 1))  # merged cells of a shared array leave fewer than d
        place = F.col("shard") * F.lit(size).cast("bigint") + F.abs(x) - 1
        rows = rows.withColumns({"_block": F.floor(place / BLOCK).cast("bigint"), "_pos": (place % BLOCK + 1).cast("int")})
        rows = rows.join(packed.select(F.col("block").alias("_block"), "vals"), "_block", "left")
        # Beyond the last shard that holds anything every cell is empty.
        value = F.when(x.isNotNull(), F.coalesce(F.try_element_at("vals", F.col("_pos")), F.lit(0)) * F.signum(x).cast("bigint"))
        rows = rows.withColumn(f"v{k}", value).drop("_block", "_pos", "vals")
    return rows


def _blocks(sketch: Sketch, items: DataFrame, out: list[str], shards: int) -> DataFrame:
    spec = sketch.spec
    rows = looked_up(items, sketch, shards)
    if spec.query == "denoised":
        rows = rows.join(F.broadcast(_sums(sketch)), "shard", "left")  # a row a shard, fewer than its counters
    return rows.select(*out, answered([F.col(f"v{k}") for k in range(spec.d)], _sum_columns(spec) if spec.query == "denoised" else [], spec).alias("est"))
