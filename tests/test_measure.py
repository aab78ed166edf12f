"""Measures on degenerate test sets."""

import math

from pointcount.operators.measure import spearman


def test_equal_ranks_have_no_correlation(spark):
    rows = [("a", 1.0, 1.0), ("a", 1.0, 2.0), ("a", 1.0, 3.0), ("b", 1.0, 3.0), ("b", 2.0, 2.0), ("b", 3.0, 1.0), ("c", 1.0, 1.0)]
    got = {r["g"]: (r["n"], r["rho"]) for r in spearman(spark.createDataFrame(rows, "g string, x double, y double"), "x", "y", ["g"]).collect()}
    assert got["a"][0] == 3 and math.isnan(got["a"][1]) and math.isnan(got["c"][1])
    assert got["b"][0] == 3 and abs(got["b"][1] + 1) < 1e-12
