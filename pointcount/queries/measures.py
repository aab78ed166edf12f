"""Accuracy and cost measures, and association scores, on exact and additive estimates."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import association as A
from ..operators import measure as M
from ..operators.algebra import build
from ..operators.estimate import estimate
from ..operators.exact import builtin_estimates, exact_counts
from ..operators.sketch import space_bytes
from ..operators.streams import chunk, key_stream
from ..sources.io import read_table
from ..spec import SketchSpec
from . import text
from .sketches import W, additive_spec, with_truth
from .streams import STOPPED, kept_tokens, pair_stream, part_stream

CATALOG: dict = {}


def part_est(s, d, name):
    return with_truth(s, d, additive_spec(name))


def part_sql(name: str, select: str) -> str:
    spec = additive_spec(name)
    return f"WITH {text.PART}, {text.grid(spec)}, {text.estimates(spec)}, r AS (SELECT item, true_n, round(est, 6) AS est FROM est) {select}"


#: Added before rounding on both sides, so that values half-way between two digits go one way.
NUDGE = 1e-9
ERR = "(est - true_n) / CAST(true_n AS DOUBLE)"
for name in ("row_min", "flat_min", "row_denoised", "row_signed"):
    CATALOG[f"measure_mre_{name}"] = (
        lambda s, d, name=name: M.mre(part_est(s, d, name)).select("true_n", "n_items", F.round(F.col("mre") + NUDGE, 6).alias("mre")),
        part_sql(name, f"SELECT true_n, count(*) AS n_items, round(avg(abs({ERR})) + {NUDGE}, 6) AS mre FROM r GROUP BY true_n"),
    )
for name in ("row_denoised", "row_signed"):
    CATALOG[f"measure_split_{name}"] = (
        lambda s, d, name=name: M.mre_split(part_est(s, d, name)).select("true_n", "n_items", F.round(F.col("oe") + NUDGE, 6).alias("oe"), F.round(F.col("ue") + NUDGE, 6).alias("ue")),
        part_sql(name, f"SELECT true_n, count(*) AS n_items, round(avg(greatest({ERR}, 0)) + {NUDGE}, 6) AS oe, round(avg(least({ERR}, 0)) + {NUDGE}, 6) AS ue FROM r GROUP BY true_n"),
    )
CATALOG["measure_split_signed_denominator"] = (
    lambda s, d: M.mre_split(part_est(s, d, "row_signed"), "signed").select("true_n", "n_items", F.round(F.col("oe") + NUDGE, 6).alias("oe"), F.round(F.col("ue") + NUDGE, 6).alias("ue")),
    part_sql("row_signed", f"SELECT true_n, count(*) AS n_items, round(coalesce(avg({ERR}) FILTER (WHERE {ERR} > 0), 0) + {NUDGE}, 6) AS oe, round(coalesce(avg({ERR}) FILTER (WHERE {ERR} < 0), 0) + {NUDGE}, 6) AS ue FROM r GROUP BY true_n"),
)
CATALOG["measure_bands"] = (
    lambda s, d: M.by_band(part_est(s, d, "row_min")).select("band", "n_items", F.round(F.col("mre") + NUDGE, 6).alias("mre")),
    part_sql("row_min", f"SELECT CASE WHEN true_n < 10 THEN 'low' WHEN true_n < 1000 THEN 'mid' ELSE 'high' END AS band, count(*) AS n_items, round(avg(abs({ERR})) + {NUDGE}, 6) AS mre FROM r GROUP BY 1"),
)
CHUNKED = "stream AS (SELECT CAST(l_partkey AS VARCHAR) AS item, 1::BIGINT AS c, (l_orderkey % 10)::INTEGER AS chunk FROM lineitem)"


def chunked_parts(s, d):
    rows = read_table(s, d, "lineitem").select(F.col("l_partkey").cast("string").alias("item"), F.lit(1).cast("bigint").alias("c"), F.pmod("l_orderkey", F.lit(10)).cast("int").alias("chunk"))
    return rows


def chunk_errors(s, d, spec):
    stream = chunked_parts(s, d)
    exact = stream.groupBy("chunk", "item").agg(F.sum("c").alias("true_n"))
    return M.mre(estimate(build(stream, spec), exact, keep=("true_n",)), ["chunk"])


_chunk_spec = SketchSpec("row_min", 200)
CATALOG["measure_chunk_mean"] = (
    lambda s, d: M.mean_over_chunks(chunk_errors(s, d, _chunk_spec), ["mre"]).select("true_n", "n_chunks", F.round(F.col("mre") + NUDGE, 6).alias("mre")),
    f"WITH {CHUNKED}, {text.grid(_chunk_spec, 'chunk, ')}, {text.estimates(_chunk_spec, 'chunk, ')}, m AS (SELECT chunk, true_n, avg(abs({ERR})) AS mre FROM est GROUP BY ALL) SELECT true_n, count(*) AS n_chunks, round(avg(mre) + {NUDGE}, 6) AS mre FROM m GROUP BY true_n",
)
CATALOG["measure_reduction"] = (
    lambda s, d: M.reduction(M.mre(part_est(s, d, "row_min")), M.mre(part_est(s, d, "row_denoised"))).select("true_n", F.round(F.col("factor") + NUDGE, 6).alias("factor")),
    f"WITH a AS ({part_sql('row_min', f'SELECT true_n, avg(abs({ERR})) AS mre FROM r GROUP BY true_n')}), b AS ({part_sql('row_denoised', f'SELECT true_n, avg(abs({ERR})) AS mre FROM r GROUP BY true_n')}) SELECT true_n, round(a.mre / b.mre + {NUDGE}, 6) AS factor FROM a JOIN b USING (true_n) WHERE b.mre > 0",
)
KS = [10, 100, 250, 500, 750, 1000]


def ranked(df, score, k=1000):
    return df.orderBy(F.desc(score), "item").limit(k)


def top_recall(s, d):
    from pyspark.sql import Window

    est = part_est(s, d, "row_min")
    rank = lambda c: ranked(est, c).withColumn("rk", F.row_number().over(Window.orderBy(F.desc(c), "item"))).select("item", "rk")
    return M.topk_recall(rank("true_n"), rank("est"), KS)


CATALOG["measure_topk_recall"] = (
    top_recall,
    part_sql("row_min", f", x AS (SELECT item, row_number() OVER (ORDER BY true_n DESC, item) AS a, row_number() OVER (ORDER BY est DESC, item) AS b FROM r) SELECT k::INTEGER AS k, (SELECT count(*) FROM x WHERE a <= k AND b <= k) / k::DOUBLE AS recall FROM (SELECT unnest({KS}) AS k)"),
)
CATALOG["measure_accuracy"] = (
    lambda s, d: M.accuracy(part_est(s, d, "row_min").withColumn("correct", F.col("est") == F.col("true_n"))).select("n", F.round("accuracy", 6).alias("accuracy")),
    part_sql("row_min", "SELECT count(*) AS n, round(100 * avg((est = true_n)::INTEGER), 6) AS accuracy FROM r"),
)
CATALOG["measure_spearman"] = (
    lambda s, d: M.spearman(part_est(s, d, "row_signed"), "true_n", "est").select("n", F.round("rho", 6).alias("rho")),
    part_sql("row_signed", ", k AS (SELECT rank() OVER (ORDER BY true_n) + (count(*) OVER (PARTITION BY true_n) - 1) / 2.0::DOUBLE AS a, rank() OVER (ORDER BY est) + (count(*) OVER (PARTITION BY est) - 1) / 2.0::DOUBLE AS b FROM r) SELECT count(*) AS n, round(corr(a, b), 6) AS rho FROM k"),
)
_MODULUS = (1 << 41) - 21
CATALOG["measure_bootstrap"] = (
    lambda s, d: M.bootstrap(part_est(s, d, "row_min").withColumns({"a": (F.col("est") == F.col("true_n")).cast("int"), "b": (F.abs(F.col("est") - F.col("true_n")) <= 12).cast("int")}), "a", "b", 200, key="item").select(F.round("observed", 6).alias("observed"), F.round("p", 6).alias("p")),
    part_sql("row_min", f", g AS (SELECT ('0x' || substr(md5(item || ':1'), 1, 10))::BIGINT AS h1, ('0x' || substr(md5(item || ':1'), 11, 10))::BIGINT AS h2, (est = true_n)::INTEGER - (abs(est - true_n) <= 12)::INTEGER AS gap FROM r), u AS (SELECT rep, gap, ((h1 + (rep + 1) * h2) % {_MODULUS})::DOUBLE / {float(_MODULUS)}::DOUBLE AS u FROM g, (SELECT unnest(range(200)) AS rep)), w AS (SELECT rep, gap, {' + '.join(f'(u >= {b!r}::DOUBLE)::INTEGER' for b in M.POISSON)} AS wt FROM u), z AS (SELECT rep, sum(gap * wt) / greatest(sum(wt), 1)::DOUBLE AS diff FROM w GROUP BY rep) SELECT round((SELECT avg(gap) FROM g), 6) AS observed, round(least(1.0, 2 * least((SELECT avg((diff <= 0)::INTEGER) FROM z), (SELECT avg((diff >= 0)::INTEGER) FROM z))), 6) AS p"),
)
CATALOG["measure_cumulative"] = (
    lambda s, d: M.cumulative(exact_counts(pair_stream(s, d, 3))).select("n1", "pairs", F.round("share", 6).alias("share")),
    f"WITH {text.TOKENS}, {text.pairs(3)}, n AS (SELECT item, count(*) + 1 AS n1 FROM stream GROUP BY item), p AS (SELECT n1, count(*) AS pairs FROM n GROUP BY n1) SELECT n1, pairs, round(sum(pairs) OVER (ORDER BY n1) / (SELECT sum(pairs) FROM p)::DOUBLE, 6) AS share FROM p",
)
CATALOG["measure_profile"] = (
    lambda s, d: M.stream_profile(pair_stream(s, d, 7)),
    f"WITH {text.TOKENS}, {text.pairs(7)} SELECT sum(c)::BIGINT AS tokens, count(DISTINCT item) AS types FROM stream",
)
CATALOG["measure_space"] = (
    lambda s, d: M.exact_bytes(exact_counts(pair_stream(s, d, 7))).select("bytes", F.lit(space_bytes(SketchSpec("row_min", 45_866))).cast("bigint").alias("sketch_bytes")),
    f"WITH {text.TOKENS}, {text.pairs(7)} SELECT sum(strlen(item) + 8)::BIGINT AS bytes, {45_866 * 3 * 4}::BIGINT AS sketch_bytes FROM (SELECT DISTINCT item FROM stream)",
)
BOUNDED = {"row_min": 2 / W, "row_signed": (2 / W) ** 0.5, "row_min_cu": 2 / W, "decay_linear_cu": 2 / W, "decay_sqrt_cu": 2 / W}
PART_SEQ = ["l_orderkey", "l_linenumber", "l_partkey"]
ORDERED_PARTS = "stream AS (SELECT CAST(l_partkey AS VARCHAR) AS item, 1::BIGINT AS c, l_orderkey, l_linenumber, l_partkey FROM lineitem)"


def ordered_parts(s, d):
    return key_stream(read_table(s, d, "lineitem"), ["l_partkey"], seq=PART_SEQ)


def ordered_est(s, d, spec):
    """item, true_n, est and the windows closed, over the part keys of line items in their order."""
    stream = ordered_parts(s, d)
    built = build(stream, spec, PART_SEQ)
    return estimate(built, exact_counts(stream), keep=("true_n",)).crossJoin(F.broadcast(built.totals.select("windows_closed")))  # one row


def ordered_sql(spec: SketchSpec) -> str:
    """CTEs to ``r`` (item, true_n, est)."""
    if spec.additive:
        return f"WITH {ORDERED_PARTS}, {text.grid(spec)}, {text.estimates(spec)}, r AS (SELECT * FROM est)"
    return f"WITH {ORDERED_PARTS}, truth AS (SELECT item, sum(c)::BIGINT AS true_n FROM stream GROUP BY item), {text.folded(spec, 'stream', ', '.join(PART_SEQ))}, {text.fold_estimates(spec, 'truth', 'item, true_n')}, r AS (SELECT * FROM est)"


for name, eps in BOUNDED.items():
    spec = SketchSpec(name, W)
    windows = f"n // {spec.window}" if name.startswith("decay") else "0"
    CATALOG[f"measure_bound_violations_{name}"] = (
        lambda s, d, spec=spec, eps=eps: M.bound_violations(ordered_est(s, d, spec), eps, F.col("windows_closed")).select(*[F.round(c, 6).alias(c) for c in ("over_n", "over_l2", "below")]),
        f"{ordered_sql(spec)}, t AS (SELECT sum(true_n) AS n, sqrt(sum(true_n::DOUBLE * true_n)) AS l2 FROM r) SELECT round(avg((est - true_n > {eps!r}::DOUBLE * n)::INTEGER), 6) AS over_n, round(avg((abs(est - true_n) > {eps!r}::DOUBLE * l2)::INTEGER), 6) AS over_l2, round(avg((est - true_n < -({windows}))::INTEGER), 6) AS below FROM r, t",
    )
#: Additive method -> its conservative form.
CONSERVATIVE = {"row_min": "row_min_cu", "flat_min": "flat_min_cu", "row_denoised": "row_denoised_cu", "row_signed": "row_signed_cu"}


def tenths(spec: SketchSpec) -> SketchSpec:
    """The spec in ten shards of the same counters together, if its updates have an order."""
    return spec if spec.additive else spec.of(spec.method, layout="sharded", parts=10)


def shared(s, d, method, w=160):
    spec = tenths(SketchSpec(method, w))
    stream = ordered_parts(s, d)
    return estimate(build(stream, spec.of(spec.grid), PART_SEQ).answering(method), exact_counts(stream), keep=("true_n",))


for base, better in CONSERVATIVE.items():
    mres = [f"SELECT true_n, avg(abs({ERR})) AS mre FROM r GROUP BY true_n"] * 2
    CATALOG[f"measure_reduction_{better}"] = (
        lambda s, d, base=base, better=better: M.reduction(M.mre(shared(s, d, base)), M.mre(shared(s, d, better))).select("true_n", F.round(F.col("factor") + NUDGE, 5).alias("factor")),
        f"WITH a AS ({ordered_sql(SketchSpec(base, 160))} {mres[0]}), b AS ({ordered_sql(tenths(SketchSpec(better, 160)))} {mres[1]}) SELECT true_n, round(a.mre / b.mre + {NUDGE}, 5) AS factor FROM a JOIN b USING (true_n) WHERE b.mre > 0",
    )
DEPTHS, DEPTH_COUNTERS = (1, 2, 3, 5, 8, 15), 1200


def depth_sweep(s, d):
    """Mean relative error against depth at one number of counters: few wide rows against many narrow ones."""
    stream, out = ordered_parts(s, d), None
    exact = exact_counts(stream)
    for method in ("row_min", "row_min_cu"):
        for depth in DEPTHS:
            spec = tenths(SketchSpec.from_budget(method, DEPTH_COUNTERS, depth))
            est = estimate(build(stream, spec, PART_SEQ), exact, keep=("true_n",))
            row = est.agg(F.round(F.avg(F.abs(F.expr(M.RELATIVE))) + NUDGE, 6).alias("mre")).select(F.lit(method).alias("method"), F.lit(depth).alias("d"), F.lit(spec.w).alias("w"), "mre")
            out = row if out is None else out.unionByName(row)
    return out


CATALOG["measure_depth_sweep"] = (
    depth_sweep,
    " UNION ALL ".join(f"SELECT '{m}' AS method, {k} AS d, {DEPTH_COUNTERS // k} AS w, round(avg(abs({ERR})) + {NUDGE}, 6) AS mre FROM ({ordered_sql(tenths(SketchSpec.from_budget(m, DEPTH_COUNTERS, k)))} SELECT * FROM r)" for m in ("row_min", "row_min_cu") for k in DEPTHS),
)


def java_multipliers(seed: int, n: int) -> list[int]:
    """The row multipliers of Spark's own sketch: draws below 2**31 - 1 of the 48-bit linear congruence with a seed."""
    state, out, bound = (seed ^ 0x5DEECE66D) & ((1 << 48) - 1), [], (1 << 31) - 1
    while len(out) < n:
        state = (state * 0x5DEECE66D + 0xB) & ((1 << 48) - 1)
        if state >> 17 < bound:
            out.append(state >> 17)
    return out


BUILTIN = 2 / W


def builtin_against_ours(s, d):
    """Estimates of Spark's own sketch and of ``row_min`` of the same size, side by side with the truth."""
    rows = read_table(s, d, "lineitem").select(F.col("l_partkey").alias("item"))
    theirs = builtin_estimates(rows, rows, BUILTIN, 0.875, 1).select(F.col("item").cast("string").alias("item"), F.col("est").alias("builtin"))
    ours = with_truth(s, d, additive_spec("row_min")).select("item", "true_n", F.col("est").cast("bigint").alias("est"))
    return ours.join(theirs, "item")


def _builtin_sql() -> str:
    at = lambda m: f"((l_partkey * {m} + ((l_partkey * {m}) >> 32)) & {(1 << 31) - 1}) % {W}"
    cells = " UNION ALL ".join(f"SELECT {k} AS row, {at(m)} AS col, l_partkey FROM lineitem" for k, m in enumerate(java_multipliers(1, 3)))
    return part_sql("row_min", f", cells AS ({cells}), grid2 AS (SELECT row, col, count(*) AS v FROM cells GROUP BY ALL), theirs AS (SELECT CAST(l_partkey AS VARCHAR) AS item, min(v) AS builtin FROM (SELECT DISTINCT * FROM cells) JOIN grid2 USING (row, col) GROUP BY 1) SELECT item, true_n, est::BIGINT AS est, builtin FROM r JOIN theirs USING (item)")


CATALOG["measure_builtin_sketch"] = (builtin_against_ours, _builtin_sql())
CATALOG["measure_chunk_profile"] = (
    lambda s, d: chunk(pair_stream(s, d, 3)).groupBy("chunk").agg(F.count(F.lit(1)).alias("tokens"), F.countDistinct("item").alias("types")).agg(F.round(F.avg("tokens"), 6).alias("tokens"), F.round(F.avg("types"), 6).alias("types")),
    f"WITH {text.TOKENS}, {text.pairs(3)}, k AS (SELECT doc_id % 10 AS chunk, count(*) AS tokens, count(DISTINCT item) AS types FROM stream GROUP BY 1) SELECT round(avg(tokens), 6) AS tokens, round(avg(types), 6) AS types FROM k",
)


def pair_counts(s, d, size=7):
    from ..operators.streams import window_pairs

    return window_pairs(kept_tokens(s, d), size).groupBy("w1", "w2").agg(F.sum("c").alias("n_xy"))


MARGINS = f"""WITH {STOPPED}, {text.pairs(7, False, 'kept')}, counts AS (SELECT w1, w2, sum(c)::BIGINT AS n_xy FROM pairs GROUP BY ALL),
ends AS (SELECT w1 AS word, n_xy FROM counts UNION ALL SELECT w2, n_xy FROM counts), margin AS (SELECT word, sum(n_xy)::BIGINT AS m FROM ends GROUP BY word),
scored AS (SELECT c.*, x.m AS n_x, y.m AS n_y, (SELECT sum(n_xy)::BIGINT FROM counts) AS n FROM counts c JOIN margin x ON x.word = w1 JOIN margin y ON y.word = w2)"""
PMI = "ln(n_xy::DOUBLE * n / (n_x::DOUBLE * n_y))"


def _llr_sql() -> str:
    both = "greatest(0.0::DOUBLE, least(n_xy::DOUBLE, n_x::DOUBLE, n_y::DOUBLE))"
    x, y, t = "n_x::DOUBLE", "n_y::DOUBLE", "n::DOUBLE"
    cells = [(both, f"({x} * {y})"), (f"({x} - {both})", f"({x} * ({t} - {y}))"), (f"({y} - {both})", f"(({t} - {x}) * {y})"), (f"({t} - {x} - {y} + {both})", f"(({t} - {x}) * ({t} - {y}))")]
    return "2 * (" + " + ".join(f"CASE WHEN {o} > 0 THEN {o} * ln({o} * {t} / {e}) ELSE 0 END" for o, e in cells) + ")"


LLR = _llr_sql()


def counts_of() -> list:
    return [F.col(c) for c in ("n_xy", "n_x", "n_y", "n")]


CATALOG["assoc_pmi"] = (
    lambda s, d: A.pair_margins(pair_counts(s, d)).select("w1", "w2", F.round(A.pmi(*counts_of()), 6).alias("pmi")),
    f"{MARGINS} SELECT w1, w2, round({PMI}, 6) AS pmi FROM scored",
)
CATALOG["assoc_llr"] = (
    lambda s, d: A.pair_margins(pair_counts(s, d)).select("w1", "w2", F.round(A.llr(*counts_of()), 5).alias("llr")),
    f"{MARGINS} SELECT w1, w2, round({LLR}, 5) AS llr FROM scored",
)
CATALOG["assoc_rank_pairs"] = (
    lambda s, d: A.rank_pairs(A.pair_margins(pair_counts(s, d)).withColumn("llr", F.round(A.llr(*counts_of()), 5)), "llr", 500, ["w1", "w2"]).select("w1", "w2", "llr", "rk"),
    f"{MARGINS} SELECT w1, w2, round({LLR}, 5) AS llr, row_number() OVER (ORDER BY round({LLR}, 5) DESC, w1, w2)::INTEGER AS rk FROM scored ORDER BY llr DESC, w1, w2 LIMIT 500",
)
CATALOG["assoc_cosine_dense"] = (
    lambda s, d: _dense(s, d),
    "WITH p AS (SELECT label, unnest(embedding)::DOUBLE AS v, generate_subscripts(embedding, 1) AS k FROM embeddings), m AS (SELECT label, list(x ORDER BY k) AS mean FROM (SELECT label, k, avg(v) AS x FROM p GROUP BY ALL) GROUP BY label) SELECT vec_id, label, round(list_dot_product(embedding::DOUBLE[], mean) / sqrt(list_dot_product(embedding::DOUBLE[], embedding::DOUBLE[]) * list_dot_product(mean, mean)), 6) AS cosine FROM embeddings JOIN m USING (label)",
)


def _dense(s, d):
    """Dense cosine of each vector with the mean vector of its label; means are a row for each label."""
    e = read_table(s, d, "embeddings").select("vec_id", "label", F.col("embedding").cast("array<double>").alias("v"))
    means = e.select("label", F.posexplode("v").alias("k", "x")).groupBy("label", "k").agg(F.avg("x").alias("x")).groupBy("label").agg(F.transform(F.array_sort(F.collect_list(F.struct("k", "x"))), lambda p: p["x"]).alias("mean"))
    return e.join(means, "label").select("vec_id", "label", F.round(A.cosine_dense(F.col("v"), F.col("mean")), 6).alias("cosine"))
