"""Association scores of pairs, rankings by them, and cosines of context vectors."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def pmi(n_xy: Column, n_x: Column, n_y: Column, n: Column) -> Column:
    """Pointwise mutual information, natural log; null unless all counts are positive."""
    good = (n_xy > 0) & (n_x > 0) & (n_y > 0)
    return F.when(good, F.log(n_xy.cast("double") * n / (n_x.cast("double") * n_y)))


def llr(n_xy: Column, n_x: Column, n_y: Column, n: Column) -> Column:
    """Log-likelihood ratio of the 2x2 table; ``n_xy`` is clamped to what its margins allow."""
    both = F.greatest(F.lit(0.0), F.least(n_xy.cast("double"), n_x.cast("double"), n_y.cast("double")))
    x, y, total = n_x.cast("double"), n_y.cast("double"), n.cast("double")
    cells = [(both, x * y), (x - both, x * (total - y)), (y - both, (total - x) * y), (total - x - y + both, (total - x) * (total - y))]
    terms = [F.when(seen > 0, seen * F.log(seen * total / expected)).otherwise(0.0) for seen, expected in cells]
    return 2 * (terms[0] + terms[1] + terms[2] + terms[3])


def pair_margins(counts: DataFrame) -> DataFrame:
    """Adds n_x, n_y and n of the pair stream to counts of unordered pairs (w1, w2, n_xy).

    A word's margin is the number of pair tokens that hold it on either side.
    """
    ends = counts.select(F.col("w1").alias("word"), "n_xy").unionByName(counts.select(F.col("w2").alias("word"), "n_xy"))
    margin = ends.groupBy("word").agg(F.sum("n_xy").alias("m"))
    total = counts.agg(F.sum("n_xy").alias("n"))  # one row
    out = counts.join(margin.select(F.col("word").alias("w1"), F.col("m").alias("n_x")), "w1").join(margin.select(F.col("word").alias("w2"), F.col("m").alias("n_y")), "w2")
    return out.crossJoin(F.broadcast(total))


def rank_pairs(df: DataFrame, score: str, k: int, by: list[str]) -> DataFrame:
    """The ``k`` best by ``score``, ties by ``by``: a distributed top-k, then ranks of k rows."""
    best = df.where(F.col(score).isNotNull()).orderBy(F.desc(score), *by).limit(k)
    return best.withColumn("rk", F.row_number().over(Window.orderBy(F.desc(score), *by)))


def top_contexts(df: DataFrame, score: str, k: int = 1000, by: list[str] = ()) -> DataFrame:
    """The ``k`` best contexts of each term; the filter on the rank is pushed below the shuffle."""
    rank = F.row_number().over(Window.partitionBy(*by, "term").orderBy(F.desc(score), "ctx"))
    return df.where(F.col(score).isNotNull()).withColumn("rk", rank).where(F.col("rk") <= k)


def cosine_sparse(vectors: DataFrame, pairs: DataFrame, by: list[str] = ()) -> DataFrame:
    """Cosine of context vectors (by, term, ctx, score) for each pair (by, t1, t2); terms without contexts give 0."""
    by = list(by)
    norms = vectors.groupBy(*by, "term").agg(F.sqrt(F.sum(F.col("score") * F.col("score"))).alias("norm"))
    a = vectors.select(*by, F.col("term").alias("t1"), "ctx", F.col("score").alias("s1"))
    b = vectors.select(*by, F.col("term").alias("t2"), "ctx", F.col("score").alias("s2"))
    ends = pairs.select(*by, "t1", "t2").distinct()
    dots = ends.join(a, [*by, "t1"]).join(b, [*by, "t2", "ctx"]).groupBy(*by, "t1", "t2").agg(F.sum(F.col("s1") * F.col("s2")).alias("dot"))
    n1, n2 = norms.select(*by, F.col("term").alias("t1"), F.col("norm").alias("n1")), norms.select(*by, F.col("term").alias("t2"), F.col("norm").alias("n2"))
    out = pairs.join(dots, [*by, "t1", "t2"], "left").join(n1, [*by, "t1"], "left").join(n2, [*by, "t2"], "left")
    good = F.col("n1") * F.col("n2") > 0
    return out.withColumn("cosine", F.coalesce(F.when(good, F.col("dot") / (F.col("n1") * F.col("n2"))), F.lit(0.0))).drop("dot", "n1", "n2")


def cosine_dense(a: Column, b: Column) -> Column:
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, v: s + v)
    return dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))
