"""SQL functions and table functions of the engine."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, Row, SparkSession
from pyspark.sql import functions as F

from .functions.hashing import PRIME, coefficients
from .operators.algebra import build
from .operators.sequential import Grid
from .operators.sketch import header
from .sources.io import read_table
from .spec import SketchSpec


def _cells_expression() -> str:
    """SQL for the signed cells of ``item`` in ``d`` rows of ``w`` columns of a ``seed``: the coefficients are digests of
    seed, use, row and place, so literals fold them into constants."""
    limb = [f"CAST(conv(substring(md5(CAST(item AS BINARY)), {1 + 5 * i}, 5), 16, 10) AS BIGINT)" for i in range(3)]
    draw = lambda use, i: f"CAST(conv(substring(sha2(concat_ws('/', seed, '{use}', k, {i}), 256), 1, 15), 16, 10) AS BIGINT)"
    form = lambda use: f"(({draw(use, 0)} % {PRIME}L + " + " + ".join(f"(1 + {draw(use, i + 1)} % {PRIME - 1}L) * {x}" for i, x in enumerate(limb)) + f") % {PRIME}L)"
    return f"transform(sequence(0, d - 1), k -> named_struct('row', k, 'col', {form('row')} % w, 'sign', CASE WHEN {form('sign')} % 2 = 0 THEN 1 ELSE -1 END))"


class Cells:
    """Signed cell numbers of items in plain Python, the digits of the "limb" family."""

    def __init__(self, spec: SketchSpec, most: int = 200_000) -> None:
        self.spec, self.most, self.known = spec, most, {}
        use = "flat" if spec.family == "flat" else "row"
        self.forms = [(coefficients(spec.seed, use, k), coefficients(spec.seed, "sign", k), 0 if use == "flat" else k * spec.width) for k in range(spec.d)]

    def of(self, item: str) -> list[int]:
        if item not in self.known:
            if len(self.known) >= self.most:
                self.known.clear()
            digest = hashlib.md5(item.encode()).hexdigest()
            limb = [int(digest[5 * i : 5 * i + 5], 16) for i in range(3)]
            value = lambda a: (a[0] + sum(x * y for x, y in zip(a[1:], limb))) % PRIME
            self.known[item] = [(begin + value(own) % self.spec.width + 1) * (-1 if self.spec.signed and value(sign) % 2 else 1) for own, sign, begin in self.forms]
        return self.known[item]


class BuildSketch:
    """Table function ``build_sketch(TABLE(...), method, w, d, seed)`` over (shard, seq, item, c), partitioned by shard and
    ordered by seq: non-zero cells of an order-dependent sketch of each shard."""

    def __init__(self) -> None:
        self.grid: Grid | None = None
        self.shard = None

    def eval(self, row: Row, method: str, w: int, d: int, seed: int) -> None:
        if self.grid is None:
            spec = SketchSpec(method, w, d, seed)
            if spec.additive:
                raise ValueError("additive sketches are plain sums of sketch_cells")
            self.grid, self.cells = Grid(spec), Cells(spec)
        self.shard = row["shard"]
        if row["item"] is not None and row["c"] is not None:
            self.grid.update(self.cells.of(row["item"]), row["c"])

    def terminate(self) -> Iterator[tuple]:
        spec = self.grid.spec if self.grid else None
        for i, v in enumerate(self.grid.values if self.grid else ()):
            if v:
                yield (self.shard, 0, i, v) if spec.family == "flat" else (self.shard, i // spec.width, i % spec.width, v)


def largest_estimate(spec: SketchSpec):
    """Largest conservative estimate among the items of a group; counts are summed and taken in the items' order, so the
    result does not hang on the order of the rows."""

    def run(items: pd.Series) -> int:
        grid, cells, counts = Grid(spec), Cells(spec), items.value_counts()
        for item in sorted(counts.index):
            grid.update(cells.of(item), int(counts[item]))
        return max((min(grid.values[i - 1] for i in cells.of(item)) for item in counts.index), default=0)

    return run


def cu_estimate(items: F.Column, w: int = 256, d: int = 3, seed: int = 1) -> F.Column:
    """Grouped aggregate in Python, for small groups only: a group reaches one worker whole."""
    run = largest_estimate(SketchSpec("row_min_cu", w, d, seed))

    def aggregate(items: pd.Series) -> int:
        return run(items)

    return F.pandas_udf(aggregate, "bigint")(items)


def register(spark: SparkSession) -> None:
    """Make ``sketch_cells(item, w, d, seed)``, ``pmi``, ``llr`` and ``build_sketch`` known to SQL."""
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION sketch_cells(item STRING, w BIGINT, d INT, seed INT) RETURNS ARRAY<STRUCT<row: INT, col: BIGINT, sign: INT>> RETURN {_cells_expression()}")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION pmi(n_xy DOUBLE, n_x DOUBLE, n_y DOUBLE, n DOUBLE) RETURNS DOUBLE RETURN CASE WHEN n_xy > 0 AND n_x > 0 AND n_y > 0 THEN ln(n_xy * n / (n_x * n_y)) END")
    both = "greatest(0D, least(a, x, y))"
    cells = [(both, "x * y"), (f"x - {both}", "x * (n - y)"), (f"y - {both}", "(n - x) * y"), (f"n - x - y + {both}", "(n - x) * (n - y)")]
    body = " + ".join(f"CASE WHEN ({o}) > 0 THEN ({o}) * ln(({o}) * n / ({e})) ELSE 0D END" for o, e in cells)
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION llr(a DOUBLE, x DOUBLE, y DOUBLE, n DOUBLE) RETURNS DOUBLE RETURN 2 * ({body})")
    spark.udtf.register("build_sketch", F.udtf(BuildSketch, returnType="shard int, row int, col bigint, val bigint"))


def sketch_header_row(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = read_table(spark, sf_dir, "lineitem").select(F.col("l_partkey").cast("string").alias("item"), F.lit(1).cast("bigint").alias("c"))
    return header(build(rows, SketchSpec("row_min", 500)), "parts", "lineitem")
