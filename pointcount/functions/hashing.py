"""Hash families as plain column expressions.

An item is hashed once to a fingerprint, one BIGINT; shards, cells and signs are arithmetic on the fingerprint. Items of
equal fingerprint have equal cells, so counts may be summed by fingerprint before cells are made.

The portable family takes the first 60 bits of the item's MD5 digest as three 20-bit limbs and affine forms over them
modulo a prime below 2**41, so products stay below 2**61 and their sum below 2**63: exact in BIGINT under ANSI rules, and
the same digits in any SQL engine. Coefficients come from the seed. The fast family is Spark's own 64-bit hash.
"""

from __future__ import annotations

import hashlib

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..spec import SketchSpec

PRIME = (1 << 41) - 21
LIMBS = 3
FINGERPRINT = "fp"
_LIMB = (1 << 20) - 1


def coefficients(seed: int, use: str, k: int) -> list[int]:
    """Four numbers below the prime for one hash function of a seed."""
    draw = lambda i: int(hashlib.sha256(f"{seed}/{use}/{k}/{i}".encode()).hexdigest()[:15], 16)
    return [draw(0) % PRIME, *(1 + draw(i) % (PRIME - 1) for i in range(1, LIMBS + 1))]


def affine(seed: int, use: str, k: int, limbs: list[str] = ("l1", "l2", "l3")) -> str:
    """The affine form as SQL text over limb columns; Spark and other engines read it alike."""
    a = coefficients(seed, use, k)
    return "((" + " + ".join([f"CAST({a[0]} AS BIGINT)", *(f"{c} * {x}" for c, x in zip(a[1:], limbs))]) + f") % {PRIME})"


def fingerprint(item: Column, spec: SketchSpec) -> Column:
    text = item.cast("string")
    if spec.hash_family == "xx64":
        return F.xxhash64(text, F.lit(spec.seed))
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 5 * LIMBS), 16, 10).cast("bigint")


def with_fingerprint(df: DataFrame, spec: SketchSpec) -> DataFrame:
    """Adds ``fp`` to rows with an ``item`` that lack it."""
    return df if FINGERPRINT in df.columns or spec.hash_family == "table" else df.withColumn(FINGERPRINT, fingerprint(F.col("item"), spec))


def limbs(fp: Column) -> list[Column]:
    return [F.shiftright(fp, 20 * (LIMBS - 1 - i)).bitwiseAND(F.lit(_LIMB)).alias(f"l{i + 1}") for i in range(LIMBS)]


def with_limbs(df: DataFrame, item: str = "item") -> DataFrame:
    hashed = df.withColumn(FINGERPRINT, fingerprint(F.col(item), SketchSpec("row_min", 1)))
    return hashed.select(*df.columns, *limbs(F.col(FINGERPRINT)))


def _form(spec: SketchSpec, use: str, k: int) -> Column:
    if spec.hash_family == "xx64":
        return F.pmod(F.xxhash64(F.col(FINGERPRINT), F.lit(use), F.lit(k)), F.lit(1 << 62))
    return F.expr(affine(spec.seed, use, k, [f"(shiftright({FINGERPRINT}, {20 * (LIMBS - 1 - i)}) & {_LIMB})" for i in range(LIMBS)]))


def row_hash(k: int, spec: SketchSpec) -> Column:
    """Column of row ``k``, 0 .. width-1."""
    return (_form(spec, "row", k) % F.lit(spec.width)).cast("bigint")


def flat_hash(k: int, spec: SketchSpec) -> Column:
    """Cell of the shared array."""
    return (_form(spec, "flat", k) % F.lit(spec.width)).cast("bigint")


def sign_hash(k: int, spec: SketchSpec) -> Column:
    return F.when(_form(spec, "sign", k) % 2 == 0, 1).otherwise(-1).cast("int")


def shard_of(df: DataFrame, spec: SketchSpec) -> Column:
    """The shard of a row: its ``chunk``, if the stream has one for each sketch, and inside it the item's own part,
    which is independent of the item's cells."""
    chunk = F.col("chunk").cast("int") if "chunk" in df.columns else F.lit(0).cast("int")
    if spec.layout != "sharded" or spec.hash_family == "table":
        return chunk
    return (chunk * F.lit(spec.parts) + (_form(spec, "shard", 0) % F.lit(spec.parts)).cast("int")).cast("int")


def cell_numbers(spec: SketchSpec) -> Column:
    """Array of the item's ``d`` signed cell numbers, +(cell + 1) or -(cell + 1), from the fingerprint column.

    A cell's number is ``row * width + column``. Equal cells of a shared array are not merged here.
    """
    one = F.lit(1).cast("bigint")
    out = []
    for k in range(spec.d):
        cell = flat_hash(k, spec) + one if spec.family == "flat" else row_hash(k, spec) + F.lit(k * spec.width + 1).cast("bigint")
        out.append(F.when(_form(spec, "sign", k) % 2 == 0, cell).otherwise(-cell) if spec.signed else cell)
    return F.array(*out)


def addressed(df: DataFrame, spec: SketchSpec, table: DataFrame | None = None) -> DataFrame:
    """Adds ``shard`` and ``at`` (signed cell numbers, see ``cell_numbers``) to rows with an ``item`` or fingerprint.

    ``table`` (item, row, col, sign) gives the cells of the "table" family, for examples worked by hand.
    """
    if spec.hash_family == "table":
        number = (F.col("row") * F.lit(spec.width) + F.col("col") + 1).cast("bigint") * F.col("sign")
        unsigned = number if spec.signed else F.abs(number)
        own = table.groupBy("item").agg(F.transform(F.array_sort(F.collect_list(F.struct(F.abs(number).alias("k"), unsigned.alias("v")))), lambda x: x["v"]).alias("at"))
        return df.join(F.broadcast(own), "item").withColumn("shard", shard_of(df, spec))  # the few items of an example
    hashed = with_fingerprint(df, spec)
    at = cell_numbers(spec)
    if spec.family == "flat" and spec.dedupe_cells:
        at = F.array_distinct(at)
    return hashed.withColumns({"shard": shard_of(df, spec), "at": at})
