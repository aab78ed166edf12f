"""Accuracy and cost measures over estimates (item, true_n, est)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

RELATIVE = "(est - true_n) / cast(true_n as double)"


def mre(est: DataFrame, by: list[str] = ()) -> DataFrame:
    """Mean relative error of the items that share a true count."""
    return est.groupBy(*by, "true_n").agg(F.count(F.lit(1)).alias("n_items"), F.avg(F.abs(F.expr(RELATIVE))).alias("mre"))


def mre_split(est: DataFrame, denominator: str = "all", by: list[str] = ()) -> DataFrame:
    """Over- and under-estimation parts; averaged over all items of a bucket, or over those of that sign."""
    e = F.expr(RELATIVE)
    if denominator == "all":
        over, under = F.avg(F.greatest(e, F.lit(0.0))), F.avg(F.least(e, F.lit(0.0)))
    else:
        over, under = F.coalesce(F.avg(F.when(e > 0, e)), F.lit(0.0)), F.coalesce(F.avg(F.when(e < 0, e)), F.lit(0.0))
    return est.groupBy(*by, "true_n").agg(F.count(F.lit(1)).alias("n_items"), over.alias("oe"), under.alias("ue"))


def mean_over_chunks(errors: DataFrame, values: list[str]) -> DataFrame:
    """Average of each bucket's measures over the chunks that have it."""
    return errors.groupBy("true_n").agg(F.count(F.lit(1)).alias("n_chunks"), *[F.avg(v).alias(v) for v in values])


def band(true_n: str = "true_n") -> F.Column:
    """Low, mid or high frequency."""
    n = F.col(true_n)
    return F.when(n < 10, "low").when(n < 1000, "mid").otherwise("high")


def by_band(est: DataFrame) -> DataFrame:
    return est.groupBy(band().alias("band")).agg(F.count(F.lit(1)).alias("n_items"), F.avg(F.abs(F.expr(RELATIVE))).alias("mre"))


def topk_recall(exact: DataFrame, approx: DataFrame, ks: list[int], key: str = "item") -> DataFrame:
    """Share of the exact top K (ranks ``rk``) that is in the approximate top K; both hold the largest K at least."""
    both = exact.select(key, F.col("rk").alias("r1")).join(approx.select(key, F.col("rk").alias("r2")), key)
    worst = both.select(F.greatest("r1", "r2").alias("r"))
    grid = F.explode(F.array(*map(F.lit, ks))).alias("k")
    found = worst.select("r", grid).where("r <= k").groupBy("k").agg(F.count(F.lit(1)).alias("hits"))
    all_k = exact.sparkSession.createDataFrame([(k,) for k in ks], "k int")
    return all_k.join(found, "k", "left").select("k", (F.coalesce("hits", F.lit(0)) / F.col("k")).alias("recall"))


def accuracy(df: DataFrame, correct: str = "correct", by: list[str] = ()) -> DataFrame:
    """Percent of instances that are right; ``correct`` may be fractional for ties."""
    return df.groupBy(*by).agg(F.count(F.lit(1)).alias("n"), (100 * F.avg(F.col(correct).cast("double"))).alias("accuracy"))


def average_rank(col: str, by: list[str] = ()) -> F.Column:
    """Rank with ties averaged."""
    w = Window.partitionBy(*map(F.col, by)).orderBy(col)
    return F.rank().over(w) + (F.count(F.lit(1)).over(Window.partitionBy(*map(F.col, by), col)) - 1) / 2


def spearman(df: DataFrame, a: str, b: str, by: list[str] = ()) -> DataFrame:
    """Spearman's rank correlation: Pearson's of average ranks, NaN where either side has equal values only. For test
    sets, not for streams."""
    ranked = df.select(*by, average_rank(a, by).alias("ra"), average_rank(b, by).alias("rb"))
    varied = (F.min("ra") < F.max("ra")) & (F.min("rb") < F.max("rb"))
    sums = ranked.groupBy(*by).agg(F.count(F.lit(1)).alias("n"), varied.alias("varied"), F.covar_pop("ra", "rb").alias("xy"), F.stddev_pop("ra").alias("x"), F.stddev_pop("rb").alias("y"))
    return sums.select(*by, "n", F.when(F.col("varied"), F.col("xy") / (F.col("x") * F.col("y"))).otherwise(F.lit(float("nan"))).alias("rho"))


#: Distribution function of Poisson(1) at 0, 1, ..., 5.
POISSON = [0.36787944117144233, 0.7357588823428847, 0.9196986029286058, 0.9810118431238462, 0.9963401531726563, 0.9994058151824183]
#: Below 2**41, so that a resample's number times an instance's stays exact.
_MODULUS = (1 << 41) - 21


def weights(key: Column, rep: Column, seed: int) -> Column:
    """A Poisson(1) weight of an instance in a resample, by hash: an instance is digested once, a resample takes an affine
    form of the digest's halves."""
    digest = F.md5(F.concat_ws(":", key.cast("string"), F.lit(str(seed))))
    part = lambda at: F.conv(F.substring(digest, at, 10), 16, 10).cast("bigint")
    u = ((part(1) + (rep + 1) * part(11)) % F.lit(_MODULUS)).cast("double") / F.lit(float(_MODULUS))
    return sum((F.when(u >= x, 1).otherwise(0) for x in POISSON[1:]), F.when(u >= POISSON[0], 1).otherwise(0))


def bootstrap(df: DataFrame, a: str, b: str | list[str], n: int = 1000, seed: int = 1, key: str = "inst_id", by: list[str] = ()) -> DataFrame:
    """Paired bootstrap of the difference of means of ``a`` and each of ``b``: observed difference and two-sided p.

    A resample weighs each instance by a Poisson(1) draw made from a hash of (instance, resample), so it can be
    repeated; instances times ``n`` rows are made and summed, nothing is sorted. With a list ``b`` there is a row for
    each of them (``against``).
    """
    others = [b] if isinstance(b, str) else list(b)
    rep = F.explode(F.sequence(F.lit(0), F.lit(n - 1))).alias("rep")
    gaps = [(F.col(a).cast("double") - F.col(x).cast("double")).alias(f"g{i}") for i, x in enumerate(others)]
    drawn = df.select(*by, F.col(key).alias("_key"), *gaps).select("*", rep).withColumn("wt", weights(F.col("_key"), F.col("rep").cast("bigint"), seed))
    diffs = drawn.groupBy(*by, "rep").agg(*[(F.sum(F.col(f"g{i}") * F.col("wt")) / F.greatest(F.sum("wt"), F.lit(1))).alias(f"d{i}") for i in range(len(others))])
    share = lambda c: F.avg(F.when(c, 1.0).otherwise(0.0))
    p = [F.least(F.lit(1.0), 2 * F.least(share(F.col(f"d{i}") <= 0), share(F.col(f"d{i}") >= 0))).alias(f"p{i}") for i in range(len(others))]
    seen = df.groupBy(*by).agg(*[F.avg(F.col(a).cast("double") - F.col(x).cast("double")).alias(f"o{i}") for i, x in enumerate(others)])
    tests = diffs.groupBy(*by).agg(*p)
    both = seen.join(tests, list(by)) if by else seen.crossJoin(F.broadcast(tests))  # one row each
    rows = both.select(*by, F.explode(F.array(*[F.struct(F.lit(x).alias("against"), F.col(f"o{i}").alias("observed"), F.col(f"p{i}").alias("p")) for i, x in enumerate(others)])).alias("x")).select(*by, "x.*")
    return rows.drop("against") if isinstance(b, str) else rows


def cumulative(df: DataFrame, count: str = "true_n") -> DataFrame:
    """Cumulative share of test pairs by true count plus one."""
    per = df.groupBy((F.col(count) + 1).alias("n1")).agg(F.count(F.lit(1)).alias("pairs"))
    running = F.sum("pairs").over(Window.orderBy("n1").rowsBetween(Window.unboundedPreceding, Window.currentRow))
    return per.select("n1", "pairs", (running / F.sum("pairs").over(Window.partitionBy())).alias("share"))


def stream_profile(stream: DataFrame) -> DataFrame:
    """Tokens and types of a stream."""
    return stream.groupBy("item").agg(F.sum("c").alias("n")).agg(F.coalesce(F.sum("n"), F.lit(0)).alias("tokens"), F.count(F.lit(1)).alias("types"))


def exact_bytes(counts: DataFrame) -> DataFrame:
    """Bytes of an uncompressed table of items and counts."""
    return counts.agg(F.coalesce(F.sum(F.octet_length("item") + 8), F.lit(0)).cast("bigint").alias("bytes"))


def bound_violations(est: DataFrame, eps: float, windows: int | F.Column = 0) -> DataFrame:
    """Share of items over eps * N, over eps * L2, and below the true count less the closed windows."""
    totals = est.agg(F.sum("true_n").alias("n"), F.sqrt(F.sum(F.col("true_n").cast("double") * F.col("true_n"))).alias("l2"))
    e = F.col("est") - F.col("true_n")
    rows = est.crossJoin(F.broadcast(totals))  # one row
    share = lambda c: F.avg(F.when(c, 1.0).otherwise(0.0))
    return rows.agg(share(e > eps * F.col("n")).alias("over_n"), share(F.abs(e) > eps * F.col("l2")).alias("over_l2"), share(e < -(windows if isinstance(windows, Column) else F.lit(windows))).alias("below"))


def reduction(base: DataFrame, better: DataFrame) -> DataFrame:
    """Factor by which a bucket's error falls from one method to another."""
    both = base.select("true_n", F.col("mre").alias("m1")).join(better.select("true_n", F.col("mre").alias("m2")), "true_n")
    return both.where("m2 > 0").select("true_n", (F.col("m1") / F.col("m2")).alias("factor"))
