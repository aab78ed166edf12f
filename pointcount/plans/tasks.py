"""The experiment workloads: error by frequency, association rankings, confounder choice, word polarity, similarity.

Each task takes the documents and the sketches' size as counters for each type or token of its stream (or no method, for
exact counts) and gives its measure as a DataFrame. Streams, vocabularies and test sets are whole; sketches are built in
shards of fixed width (``planner.sized``), whose number follows the stream, and probed by the planner's strategy.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import association as A
from ..operators import measure as M
from ..operators import packed
from ..operators import streams as S
from ..operators.algebra import build
from ..operators.exact import exact_counts_for
from ..operators.relational import numbered
from ..operators.sketch import TOTALS, Sketch
from ..sources.io import written
from ..spec import METHODS, SketchSpec
from . import planner

PAIR_SEQ = ["doc_id", "sid", "pos", "dist"]
# Negative seed words of the polarity task.
NEGATIVE = ["idiot", "moron", "scum", "loser", "trash", "stupid", "pathetic"]
SEEDS_A_SIDE, TEST_WORDS = 7, 64
STRATEGIES = ["random", "buckets", "neighbor"]
#: The methods that go through the language tasks.
TASK_METHODS = ["row_min_cu", "row_denoised_cu", "decay_linear_cu"]
#: Counters for each type in the size tables of the three language tasks.
PSEUDO_RATIOS, POLARITY_RATIOS, SIMILARITY_RATIOS = [0.53, 1.06, 2.1, 5.3, 10.6], {"half": 10.5, "all": 2.5}, [0.047, 0.23, 0.93]
RESAMPLES = 1000


def kept(docs: DataFrame, lang: str = "en") -> DataFrame:
    return S.drop_stop(S.tokens(docs.where(F.col("lang") == lang).select("doc_id", "text")), S.STOP_WORDS[lang])


def grids(stream: DataFrame, specs: list[SketchSpec], seq: list[str]) -> dict[str, Sketch]:
    """A sketch for each method; methods that share a grid share its build."""
    built: dict[str, Sketch] = {}
    for spec in specs:
        if spec.grid not in built:
            built[spec.grid] = build(stream, spec.of(spec.grid, cap_with_min=None), seq)
    return {spec.method: built[spec.grid].answering(spec.method, cap_with_min=spec.cap_with_min) for spec in specs}


def estimates(stream: DataFrame, probes: DataFrame, methods: list[str], size: dict, seq: list[str], exact: DataFrame | None = None) -> DataFrame:
    """Distinct items of ``probes`` with an estimate in a column for each method; "exact" is a method too.

    ``size``: scale, ratio and other arguments of ``planner.sized``. ``exact`` is the stream to count the probes in, if
    less of it is enough.
    """
    out, keep = probes.select("item").where("item is not null").distinct(), []
    approximate = [m for m in methods if m != "exact"]
    sketches = {}
    if approximate:
        seen = planner.profile(stream)
        sketches = grids(stream, [planner.sized(m, seen, **size) for m in approximate], seq)
    if "exact" in methods:
        out = written(exact_counts_for(stream if exact is None else exact, out).withColumnRenamed("true_n", "exact").withColumn("exact", F.col("exact").cast("double")), "counted")
        keep.append("exact")
    for method in approximate:
        out = planner.query(sketches[method], out, tuple(keep)).withColumnRenamed("est", method)
        keep.append(method)
    return out


# Error of all methods by exact count, averaged over chunks of the corpus.


def chunked_pairs(docs: DataFrame, size: int = 7, chunks: int = 10) -> DataFrame:
    pairs = S.window_pairs(S.tokens(docs.select("doc_id", "text")), size)
    return pairs.withColumn("chunk", F.pmod("doc_id", F.lit(chunks)).cast("int"))


def all_estimates(stream: DataFrame, methods: list[str], seq: list[str], scale: str = "tokens", ratio: float | None = None, d: int = 3, **options) -> DataFrame:
    """method, (chunk,) item, true_n, est: one exact table, and a grid for each group of methods that share one."""
    own = [c for c in ("chunk",) if c in stream.columns]
    exact = written(stream.where("item is not null").groupBy(*own, "item").agg(F.sum("c").alias("true_n")), "exact")
    seen = planner.profile(exact.withColumnRenamed("true_n", "c"))
    sketches = grids(stream, [planner.sized(m, seen, scale, ratio, d, **(options if m == "row_signed_cu" else {})) for m in methods], seq)
    out = None
    for method in methods:
        est = planner.query(sketches[method], exact, ("true_n",)).withColumn("method", F.lit(method))
        out = est if out is None else out.unionByName(est)
    return out


def bucket_errors(est: DataFrame) -> DataFrame:
    """method, true_n, n_chunks, n_items, mre, oe, ue: bucket errors of each chunk, averaged over the chunks that have
    the bucket."""
    own = [c for c in ("chunk",) if c in est.columns]
    e = F.expr(M.RELATIVE)
    per = est.groupBy("method", *own, "true_n").agg(F.count(F.lit(1)).alias("n_items"), F.avg(F.abs(e)).alias("mre"), F.avg(F.greatest(e, F.lit(0.0))).alias("oe"), F.avg(F.least(e, F.lit(0.0))).alias("ue"))
    return over_chunks(per)


def over_chunks(per: DataFrame) -> DataFrame:
    # The nudge before rounding makes halves round one way in every engine.
    return per.groupBy("method", "true_n").agg(F.count(F.lit(1)).alias("n_chunks"), F.sum("n_items").alias("n_items"), *[F.round(F.avg(c) + 1e-9, 6).alias(c) for c in ("mre", "oe", "ue")])


def packed_errors(docs: DataFrame, methods: list[str], scale: str = "tokens", ratio: float | None = None, d: int = 3, size: int = 7, **options) -> DataFrame | None:
    """``bucket_errors`` from packed runs of the documents' pairs; None if they have none."""
    lists = packed.split_once(packed.token_lists(docs), size)
    totals = packed.pair_totals(lists)
    if not totals:
        return None
    seen = {"tokens": sum(n for _, n in totals), "chunks": len(totals)}
    if scale == "types":
        seen["types"] = packed.pair_types(lists, totals, size)
    specs = [planner.sized(m, seen, scale, ratio, d, **(options if m == "row_signed_cu" else {})) for m in methods]
    each = [packed.pair_errors(lists, totals, [s for s in specs if s.grid == grid], size) for grid in dict.fromkeys(s.grid for s in specs)]
    per = reduce(DataFrame.unionByName, each).groupBy("method", "chunk", "true_n").agg(F.sum("n_items").alias("n_items"), *[(F.sum(f"{x}_e") / F.sum("n_items")).alias(c) for x, c in (("abs", "mre"), ("over", "oe"), ("under", "ue"))])
    return over_chunks(per)


def intrinsic(docs: DataFrame, methods: list[str] | None = None, **size) -> DataFrame:
    """Bucket errors over the window-7 pairs of ten chunks; ``size`` as for ``all_estimates``."""
    methods = methods or list(METHODS)
    out = packed_errors(docs, methods, **size)
    return bucket_errors(all_estimates(chunked_pairs(docs), methods, PAIR_SEQ, **size)) if out is None else out  # empty


# Rankings of pairs by an association score, approximate against exact.


def margins(counts: DataFrame, tokens: DataFrame, marginals: str) -> DataFrame:
    """Adds n_x, n_y, n to pair counts: margins of the pair stream ("pair") or counts of the words themselves ("word")."""
    if marginals == "pair":
        return A.pair_margins(counts)
    words = S.word_counts(tokens)
    total = words.agg(F.sum("n").alias("n"))
    one, two = words.select(F.col("word").alias("w1"), F.col("n").alias("n_x")), words.select(F.col("word").alias("w2"), F.col("n").alias("n_y"))
    return counts.join(one, "w1").join(two, "w2").crossJoin(F.broadcast(total))  # one row


def ranking_recall(docs: DataFrame, method: str, score: str, ks: list[int], size: int = 7, lang: str = "en", marginals: str = "pair", scale: str = "tokens", ratio: float | None = None) -> DataFrame:
    """k, recall of the top K pairs by PMI or log-likelihood ratio with estimated pair counts."""
    found = packed_best(docs, method, score, max(ks), size, lang, marginals, scale, ratio)
    return ranking_recall_by_rows(docs, method, score, ks, size, lang, marginals, scale, ratio) if found is None else recall_of(found, score, ks)


def packed_best(docs: DataFrame, method: str, score: str, most: int, size: int, lang: str, marginals: str, scale: str, ratio: float | None) -> DataFrame | None:
    """item, n_xy, est, n_x, n_y, n of all pairs that may be among the best, from packed runs; None where there are no
    pairs, for additive methods but ``row_min``, and for a vocabulary beyond ``packed.VOCABULARY``."""
    if METHODS[method][1] == "add" and method != "row_min":
        return None
    stop = tuple(S.STOP_WORDS[lang])
    lists = packed.token_lists(docs.where(F.col("lang") == lang).select("doc_id", "text"), 1)
    words = packed.word_margins(lists, size, stop)
    total, ends = words.agg(F.sum("n"), F.sum("m")).first()
    if not ends:
        return None
    known = packed.sent_words(words, {"pair": "m", "word": "n"}[marginals], packed.VOCABULARY)
    if known is None:
        return None
    pairs = ends // 2
    seen = {"tokens": pairs, "chunks": 1} | ({"types": packed.pair_types(lists, [(0, pairs)], size, stop)} if scale == "types" else {})
    spec = planner.sized(method, seen, scale, ratio)
    found = packed.best_pairs(lists, spec, score, most, pairs, known, {"pair": pairs, "word": total}[marginals], size, stop)
    return found.select(S.pair_key(F.col("w1"), F.col("w2")).alias("item"), "n_xy", "est", "n_x", "n_y", "n")


def ranking_recall_by_rows(docs: DataFrame, method: str, score: str, ks: list[int], size: int = 7, lang: str = "en", marginals: str = "pair", scale: str = "tokens", ratio: float | None = None) -> DataFrame:
    """``ranking_recall`` with a row for each pair."""
    tokens = kept(docs, lang)
    pairs = S.window_pairs(tokens, size)
    counts = written(pairs.groupBy("item", "w1", "w2").agg(F.sum("c").alias("n_xy")), "pair-counts")
    spec = planner.sized(method, planner.profile(counts.select("item", F.col("n_xy").alias("c"))), scale, ratio)
    est = planner.query(grids(pairs, [spec], PAIR_SEQ)[method], counts, ("w1", "w2", "n_xy"))
    return recall_of(margins(est, tokens, marginals), score, ks)


def recall_of(counted: DataFrame, score: str, ks: list[int]) -> DataFrame:
    """k, recall from item, n_xy, est, n_x, n_y, n."""
    fn = {"pmi": A.pmi, "llr": A.llr}[score]
    both = counted.select("item", fn(F.col("n_xy"), F.col("n_x"), F.col("n_y"), F.col("n")).alias("exact"), fn(F.col("est"), F.col("n_x"), F.col("n_y"), F.col("n")).alias("approx"))
    both = written(both.select("item", F.round("exact", 6).alias("exact"), F.when(F.col("approx").isNotNull(), F.round("approx", 6)).alias("approx")), "scored-pairs")
    most = max(ks)
    return M.topk_recall(A.rank_pairs(both, "exact", most, ["item"]), A.rank_pairs(both, "approx", most, ["item"]), ks).select("k", F.round("recall", 6).alias("recall"))


# Which of two words went with an anchor?


def vocabulary(docs: DataFrame) -> DataFrame:
    """Every word: word, n, r (rank by falling count, from 0), band (of log2 count), at (place in the band), band_size,
    total. Bands are runs of ranks, so their sizes and beginnings are one small aggregate."""
    ranked = numbered(S.word_counts(kept(docs)), [F.desc("n"), "word"], "r").withColumn("band", F.length(F.bin("n")))
    bands = ranked.groupBy("band").agg(F.min("r").alias("first"), F.count(F.lit(1)).alias("band_size"))
    bands = bands.withColumn("total", F.sum("band_size").over(Window.partitionBy()))  # 64 bands at most
    return ranked.join(F.broadcast(bands), "band").withColumn("at", F.col("r") - F.col("first")).drop("first")


def pseudo_instances(docs: DataFrame, strategies: list[str], most: int | None = None) -> DataFrame:
    """strategy, inst_id, anchor, truth, confounder from all neighbours in held-out documents (ids divisible by 10).

    A confounder is any word ("random"), one of the true word's log2-frequency band ("buckets") or the next by frequency
    ("neighbor"); ``most`` keeps that many of each strategy, in the order of a digest, as published test sets do.
    """
    near = S.window_pairs(kept(docs.where("doc_id % 10 = 0")), 2, ordered=True)
    key = F.md5(F.concat_ws(":", "doc_id", "sid", "pos"))
    base = near.where("w1 <> w2").select(key.alias("inst_id"), F.col("w1").alias("anchor"), F.col("w2").alias("truth"))
    base = base.withColumn("h", F.conv(F.substring("inst_id", 1, 8), 16, 10).cast("bigint"))
    words = written(vocabulary(docs), "vocabulary")
    known = base.join(words.select(F.col("word").alias("truth"), "r", (F.col("r") - F.col("at")).alias("first"), "band_size", "total"), "truth")
    want = {
        "random": F.col("h") % F.col("total"),
        "buckets": F.col("first") + F.col("h") % F.col("band_size"),
        "neighbor": F.when(F.col("r") + 1 < F.col("total"), F.col("r") + 1).otherwise(F.col("r") - 1),
    }
    draws = F.explode(F.array(*[F.struct(F.lit(x).alias("strategy"), want[x].cast("bigint").alias("want")) for x in strategies])).alias("x")
    drawn = known.select("inst_id", "anchor", "truth", draws).select("inst_id", "anchor", "truth", "x.*")
    out = drawn.join(words.select(F.col("r").alias("want"), F.col("word").alias("confounder")), "want").where("confounder <> truth")
    out = out.select("strategy", "inst_id", "anchor", "truth", "confounder")
    if most is None:
        return out
    return out.withColumn("_place", F.row_number().over(Window.partitionBy("strategy").orderBy("inst_id"))).where(F.col("_place") <= most).drop("_place")


def choices(docs: DataFrame, methods: list[str], strategies: list[str], ratio: float = 2.1, tie: str = "half", most: int | None = None) -> DataFrame:
    """strategy, inst_id, item_t, item_c, and for each method how far its choice is right: the word that co-occurs more
    often with the anchor is chosen."""
    inst = pseudo_instances(docs, strategies, most).select("strategy", "inst_id", S.pair_key(F.col("anchor"), F.col("truth")).alias("item_t"), S.pair_key(F.col("anchor"), F.col("confounder")).alias("item_c"))
    inst = written(inst, "instances")
    probes = inst.select(F.col("item_t").alias("item")).unionByName(inst.select(F.col("item_c").alias("item")))
    stream = S.window_pairs(kept(docs.where("doc_id % 10 <> 0")), 3)
    est = written(estimates(stream, probes, methods, {"scale": "types", "ratio": ratio}, PAIR_SEQ), "probe-estimates")
    side = lambda s: est.select(F.col("item").alias(f"item_{s}"), *[F.col(m).alias(f"{m}_{s}") for m in methods])
    both = inst.join(side("t"), "item_t").join(side("c"), "item_c")
    even = {"half": 0.5, "wrong": 0.0, "first": 1.0}[tie]
    right = [F.when(F.col(f"{m}_t") > F.col(f"{m}_c"), 1.0).when(F.col(f"{m}_t") == F.col(f"{m}_c"), even).otherwise(0.0).alias(m) for m in methods]
    counts = [F.col(f"exact_{s}").cast("bigint").alias(f"n_{s}") for s in ("t", "c") if "exact" in methods]
    return both.select("strategy", "inst_id", "item_t", "item_c", *counts, *right)


def pseudoword(docs: DataFrame, method: str, strategy: str, ratio: float = 2.1) -> DataFrame:
    return M.accuracy(choices(docs, [method], [strategy], ratio), method).select("n", F.round("accuracy", 6).alias("accuracy"))


def table_of(right: DataFrame, by: list[str], methods: list[str], key: str, resamples: int = RESAMPLES) -> DataFrame:
    """by, method, n, accuracy and the bootstrap p of a difference from the exact choice (1 for the exact one)."""
    each = F.explode(F.array(*[F.struct(F.lit(m).alias("method"), F.col(m).cast("double").alias("correct")) for m in methods])).alias("x")
    right = written(right, "choices")
    accuracy = M.accuracy(right.select(*by, each).select(*by, "x.*"), by=[*by, "method"])
    tests = M.bootstrap(right, "exact", [m for m in methods if m != "exact"], resamples, key=key, by=by).select(*by, F.col("against").alias("method"), "p")
    return accuracy.join(tests, [*by, "method"], "left").select(*by, "method", "n", F.round("accuracy", 6).alias("accuracy"), F.round(F.coalesce("p", F.lit(1.0)), 6).alias("p"))


def pseudoword_table(docs: DataFrame, ratio: float, methods: list[str] | None = None, resamples: int = RESAMPLES) -> DataFrame:
    """One size's rows of the confounder table: three confounder sets, three sketches and exact counts."""
    methods = ["exact", *(methods or TASK_METHODS)]
    return table_of(choices(docs, methods, STRATEGIES, ratio), ["strategy"], methods, "inst_id", resamples)


def pair_frequencies(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """task, n1 (true count + 1), pairs, share: cumulative share of distinct test pairs by their count, for the pairs of
    all three confounder sets together and for the pairs of the polarity task."""
    asked = choices(docs, ["exact"], STRATEGIES)
    pseudo = asked.select(F.col("item_t").alias("item"), F.col("n_t").alias("true_n")).unionByName(asked.select(F.col("item_c").alias("item"), F.col("n_c").alias("true_n"))).distinct()
    seeds, tests = polarity_sets(docs, labels)
    polar = polarity_estimates(docs, seeds, tests, ["exact"], {}).select("item", F.col("exact").cast("bigint").alias("true_n")).distinct()
    each = [M.cumulative(x).withColumn("task", F.lit(t)) for t, x in (("pseudoword", pseudo), ("polarity", polar))]
    return each[0].unionByName(each[1]).select("task", "n1", "pairs", F.round("share", 6).alias("share"))


# Is a word positive or negative?


def word_documents(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """word, n, docs, toxic_docs over labelled English documents."""
    marked = docs.join(labels.select("doc_id", "toxic"), "doc_id")
    words = S.drop_stop(S.tokens(marked.where("lang = 'en'").select("doc_id", "toxic", "text")), S.STOP_WORDS["en"]).select("doc_id", "toxic", F.explode_outer("tokens").alias("word")).where("word is not null")
    per = words.groupBy("word", "doc_id").agg(F.count(F.lit(1)).alias("n"), F.max("toxic").alias("toxic"))
    return per.groupBy("word").agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("docs"), F.sum("toxic").alias("toxic_docs"))


def polarity_sets(docs: DataFrame, labels: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(seeds: word, polarity) and (tests: word, gold)."""
    words = written(word_documents(docs, labels), "word-documents")
    positive = words.where("toxic_docs = 0").orderBy(F.desc("docs"), F.desc("n"), "word").limit(SEEDS_A_SIDE).select("word", F.lit(1).alias("polarity"))
    spark = docs.sparkSession
    seeds = positive.unionByName(spark.createDataFrame([(w, -1) for w in NEGATIVE], "word string, polarity int"))
    rate = docs.where("lang = 'en'").join(labels, "doc_id").agg(F.avg(F.col("toxic").cast("double")).alias("rate"))
    tests = words.where("n >= 5").join(F.broadcast(seeds), "word", "left_anti").crossJoin(F.broadcast(rate))  # 14 rows, one row
    gold = F.when(F.col("toxic_docs") == 0, 1).when(F.col("toxic_docs") > 2 * F.col("rate") * F.col("docs"), -1)
    return seeds, written(tests.withColumn("gold", gold).where("gold is not null").select("word", "gold"), "polarity-tests")


def polarity_estimates(docs: DataFrame, seeds: DataFrame, tests: DataFrame, methods: list[str], size: dict, window: int = 7) -> DataFrame:
    """word, gold, seed, polarity, item and the pair's count by each method. Exact counts look at pairs of a seed and a
    test word only; the sketches take the whole stream."""
    probes = tests.crossJoin(F.broadcast(seeds.select(F.col("word").alias("seed"), "polarity"))).withColumn("item", S.pair_key(F.col("word"), F.col("seed")))  # 14 rows a word
    sketch = packed_probed(docs, seeds, tests, size, window) if methods == ["row_min"] else None
    if sketch is not None:
        return planner.query(sketch, probes, ("word", "gold", "seed", "polarity")).withColumnRenamed("est", "row_min")
    stream = S.window_pairs(kept(docs), window)
    est = estimates(stream, probes, methods, size, PAIR_SEQ, exact=S.restrict(stream, seeds, tests))
    return probes.join(est, "item")


def packed_probed(docs: DataFrame, seeds: DataFrame, tests: DataFrame, size: dict, window: int, lang: str = "en") -> Sketch | None:
    """The cells of the ``row_min`` grid that pairs of a seed and a test word ask, from packed runs; None where there are
    no pairs and for test words beyond ``packed.VOCABULARY``."""
    stop = tuple(S.STOP_WORDS[lang])
    lists = packed.token_lists(docs.where(F.col("lang") == lang).select("doc_id", "text"), 1)
    pairs = (packed.word_margins(lists, window, stop).agg(F.sum("m")).first()[0] or 0) // 2
    if not pairs or (tests.agg(F.sum(F.octet_length("word") + 16)).first()[0] or 0) > packed.VOCABULARY:
        return None
    ends = [r["word"] for r in seeds.collect()]  # 14 rows
    asked = tests.select("word").toArrow().column("word").to_pylist()  # size checked above
    words = sorted({*ends, *asked}, key=str.encode)
    number = {w: i for i, w in enumerate(words)}
    own = lambda x: np.array([number[w] for w in x], np.int64)
    a, b = np.repeat(own(asked), len(ends)), np.tile(own(ends), len(asked))
    seen = {"tokens": pairs, "types": packed.pair_types(lists, [(0, pairs)], window, stop), "chunks": 1}
    spec = planner.sized("row_min", seen, **size)
    cells = packed.probed_cells(lists, spec, pa.array(words, pa.string()), np.minimum(a, b), np.maximum(a, b), window, stop)
    totals = docs.sparkSession.createDataFrame([(pairs, pairs, 0)], TOTALS)
    return Sketch(spec, cells, totals)


def polarity_scores(docs: DataFrame, labels: DataFrame, methods: list[str], ratio: float, marginals: str = "word") -> DataFrame:
    """word, gold, and for each method so_, evidence_ and whether the sign is right."""
    seeds, tests = polarity_sets(docs, labels)
    rows = polarity_estimates(docs, seeds, tests, methods, {"scale": "types", "ratio": ratio, "d": 5})
    tokens = kept(docs)
    if marginals == "word":
        counts = S.word_counts(tokens)
        total = counts.agg(F.sum("n").alias("total"))
    else:
        ends = S.window_pairs(tokens, 7)
        counts = ends.select(F.explode(F.array("w1", "w2")).alias("word")).groupBy("word").agg(F.count(F.lit(1)).alias("n"))
        total = ends.agg(F.count(F.lit(1)).alias("total"))
    seed_n = counts.join(F.broadcast(seeds.select("word")), "word", "left_semi").select(F.col("word").alias("seed"), F.col("n").alias("n_seed"))
    rows = rows.join(counts, "word").join(F.broadcast(seed_n), "seed").crossJoin(F.broadcast(total))  # 14 rows, one row
    scores = rows.select("word", "gold", "polarity", *[A.pmi(F.col(m), F.col("n"), F.col("n_seed"), F.col("total")).alias(m) for m in methods])
    per = scores.groupBy("word", "gold").agg(*[F.round(F.coalesce(F.sum(F.col(m) * F.col("polarity")), F.lit(0.0)), 6).alias(f"so_{m}") for m in methods], *[F.count(m).alias(f"evidence_{m}") for m in methods])
    right = [((F.col(f"so_{m}") >= 0) == (F.col("gold") > 0)).cast("double").alias(m) for m in methods]
    return per.select("word", "gold", *[f"so_{m}" for m in methods], *[f"evidence_{m}" for m in methods], *right)


def polarity(docs: DataFrame, labels: DataFrame, method: str, ratio: float, marginals: str = "word") -> DataFrame:
    scored = polarity_scores(docs, labels, [method], ratio, marginals)
    return scored.agg(F.count(F.lit(1)).alias("n"), F.round(100 * F.avg(method), 6).alias("accuracy"), F.count_if(F.col(f"evidence_{method}") == 0).alias("n_no_evidence"))


def polarity_table(docs: DataFrame, labels: DataFrame, ratio: float, resamples: int = RESAMPLES) -> DataFrame:
    methods = ["exact", *TASK_METHODS]
    return table_of(polarity_scores(docs, labels, methods, ratio), [], methods, "word", resamples)


# How alike are two words' contexts?


def similarity_pairs(docs: DataFrame, words: int = TEST_WORDS) -> DataFrame:
    """set_name, t1, t2, gold: Jaccard of the document sets of mid-frequency English words."""
    each = kept(docs).select("doc_id", F.explode_outer("tokens").alias("word")).where("word is not null")
    mid = each.groupBy("word").agg(F.count(F.lit(1)).alias("n")).where("n between 20 and 500").orderBy(F.md5("word"), "word").limit(words)
    held = each.join(F.broadcast(mid.select("word")), "word", "left_semi").distinct()
    sizes = held.groupBy("word").agg(F.count(F.lit(1)).alias("m"))
    other = held.select("doc_id", F.col("word").alias("t2"))
    both = held.join(other, "doc_id").where("word < t2").groupBy(F.col("word").alias("t1"), "t2").agg(F.count(F.lit(1)).alias("common"))
    ends = sizes.select(F.col("word").alias("t1"), F.col("m").alias("m1")).join(sizes.select(F.col("word").alias("t2"), F.col("m").alias("m2")), F.expr("t1 < t2"))
    gold = ends.join(both, ["t1", "t2"], "left").withColumn("common", F.coalesce("common", F.lit(0))).withColumn("gold", F.round(F.col("common") / (F.col("m1") + F.col("m2") - F.col("common")), 9))
    place = F.row_number().over(Window.orderBy(F.md5(F.concat_ws(":", "t1", "t2")), "t1", "t2"))  # pairs of ``words`` words
    return gold.withColumn("p", place).where("p <= 233").select(F.when(F.col("p") <= 203, "large").otherwise("small").alias("set_name"), "t1", "t2", "gold")


def similarity_cosines(docs: DataFrame, methods: list[str], scores: list[str], ratio: float, k: int = 1000, marginals: str | None = None) -> DataFrame:
    """score, method, set_name, t1, t2, gold, cosine of the test pairs' context vectors.

    ``marginals``: counts of the words themselves ("word") or of the stream of contexts ("pair"); unless given, PMI takes
    the first and the log-likelihood ratio, whose table must add up, the second.
    """
    pairs = written(similarity_pairs(docs), "similarity-pairs")
    terms = pairs.select(F.col("t1").alias("term")).unionByName(pairs.select(F.col("t2").alias("term"))).distinct()
    tokens = S.tokens(docs.where("lang = 'en'").select("doc_id", "text"))
    stream = S.contexts(tokens)
    wanted = written(stream.join(F.broadcast(terms), "term", "left_semi").select("item", "term", "ctx").distinct(), "contexts")  # second pass; 2 * 233 terms at most
    est = estimates(stream, wanted, methods, {"scale": "types", "ratio": ratio}, PAIR_SEQ)
    words = S.word_counts(tokens)
    sides = {
        "pair": (stream.groupBy("term").agg(F.sum("c").alias("n_x")), stream.groupBy("ctx").agg(F.sum("c").alias("n_y")), stream.agg(F.sum("c").alias("n"))),
        "word": (words.select(F.col("word").alias("term"), F.col("n").alias("n_x")), stream.select("ctx").distinct().withColumn("word", F.substring_index("ctx", "@", 1)).join(words, "word").select("ctx", F.col("n").alias("n_y")), words.agg(F.sum("n").alias("n"))),
    }
    found = written(wanted.join(est, "item"), "context-estimates")
    out = None
    for score in scores:
        n_x, n_y, n = sides[marginals or {"pmi": "word", "llr": "pair"}[score]]
        rows = found.join(n_x, "term").join(n_y, "ctx").crossJoin(F.broadcast(n))  # one row
        fn = {"pmi": A.pmi, "llr": A.llr}[score]
        each = F.explode(F.array(*[F.struct(F.lit(m).alias("method"), F.col(m).alias("est")) for m in methods])).alias("x")
        rows = rows.select("term", "ctx", "n_x", "n_y", "n", each).select("*", "x.*").where("est > 0")
        vectors = rows.select("method", "term", "ctx", F.round(fn(F.col("est"), F.col("n_x"), F.col("n_y"), F.col("n")), 6).alias("score"))
        best = A.top_contexts(vectors, "score", k, by=["method"]).select("method", "term", "ctx", "score")
        asked = pairs.crossJoin(docs.sparkSession.createDataFrame([(m,) for m in methods], "method string"))  # 233 pairs a method
        cos = A.cosine_sparse(best, asked, by=["method"]).withColumn("score", F.lit(score)).withColumn("cosine", F.round("cosine", 6))
        out = cos if out is None else out.unionByName(cos)
    return out.select("score", "method", "set_name", "t1", "t2", "gold", "cosine")


def similarity_table(docs: DataFrame, methods: list[str], scores: list[str], ratio: float, **options) -> DataFrame:
    """score, method, set_name, n, rho: rank correlation of context-vector cosines with the gold."""
    cos = similarity_cosines(docs, methods, scores, ratio, **options)
    by = ["score", "method", "set_name"]
    return M.spearman(cos, "cosine", "gold", by).select(*by, "n", F.round("rho", 4).alias("rho"))


def similarity(docs: DataFrame, method: str, score: str, ratio: float, **options) -> DataFrame:
    return similarity_table(docs, [method], [score], ratio, **options).select("set_name", "n", "rho")


def rank_bootstrap(cos: DataFrame, resamples: int = 200, seed: int = 1) -> DataFrame:
    """score, method, set_name, p: paired bootstrap of the rank correlation of a method against that of exact counts.

    Resamples of a test set weigh its pairs (all methods alike); ranks are those of the whole set, and correlations of
    the weighted ranks follow from sums.
    """
    by = ["score", "method", "set_name"]
    ranked = cos.select(*by, "t1", "t2", M.average_rank("cosine", by).alias("x"), M.average_rank("gold", by).alias("y"))
    rep = F.explode(F.sequence(F.lit(0), F.lit(resamples - 1))).alias("rep")
    drawn = ranked.select("*", rep).withColumn("w", M.weights(F.concat_ws(":", "t1", "t2"), F.col("rep").cast("bigint"), seed))
    s = lambda e: F.sum(F.expr(f"w * ({e})"))
    sums = drawn.groupBy(*by, "rep").agg(s("1").alias("n"), s("x").alias("sx"), s("y").alias("sy"), s("x * x").alias("xx"), s("y * y").alias("yy"), s("x * y").alias("xy"))
    rho = F.expr("(n * xy - sx * sy) / sqrt(greatest((n * xx - sx * sx) * (n * yy - sy * sy), 1e-9))")
    rhos = sums.select(*by, "rep", rho.alias("rho"))
    exact = rhos.where("method = 'exact'").select("score", "set_name", "rep", F.col("rho").alias("rho0"))
    gap = rhos.where("method <> 'exact'").join(exact, ["score", "set_name", "rep"]).withColumn("gap", F.col("rho") - F.col("rho0"))
    share = lambda c: F.avg(F.when(c, 1.0).otherwise(0.0))
    return gap.groupBy(*by).agg(F.least(F.lit(1.0), 2 * F.least(share(F.col("gap") <= 0), share(F.col("gap") >= 0))).alias("p"))
