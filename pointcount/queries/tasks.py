"""The experiment workloads as queries, each with its twin in SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators.measure import POISSON
from ..operators.streams import STOP_WORDS, key_stream
from ..plans import planner
from ..plans import tasks as P
from ..sources.io import read_table
from ..spec import METHODS, SketchSpec
from . import text
from .measures import LLR, PMI
from .streams import STOPPED

CATALOG: dict = {}


def docs(s, d):
    return planner.spread(read_table(s, d, "documents").select("doc_id", "text", "lang"))


def labels(s, d):
    return read_table(s, d, "labels")


def block_spec(method: str, d: int = 3, **options) -> SketchSpec:
    """A spec with the cells of ``planner.sized``, whatever the number of shards: additive grids take theirs from SQL."""
    if SketchSpec(method, 64, d).additive:
        return SketchSpec(method, 64, d, **options)
    return SketchSpec(method, 128, d, layout="sharded", parts=2, **options)


def estimates_sql(spec: SketchSpec, probes: str, kept: str, order: str, chunked: bool = False) -> str:
    """CTEs from ``stream`` and ``sized`` to ``est`` (kept, est) of the probes (with item and kept columns)."""
    by, chunk = ("chunk, ", "chunk") if chunked else ("", "0")
    if not spec.additive:
        return f"{text.folds(spec, 'stream', order, chunk)}, {text.fold_estimates(spec, probes, kept, chunk)}"
    width = f"({text.WIDTH} * {spec.d})" if spec.family == "flat" else text.WIDTH
    own = kept.removeprefix(by)
    return f"{text.grid(spec, by, width)}, ph AS (SELECT *, {text.limbs()} FROM {probes}), {text.estimates(spec, by, 'ph', own, width)}"


ERR = "(est - true_n) / CAST(true_n AS DOUBLE)"
CHUNKED = f"{text.TOKENS}, {text.pairs(7)}".replace("w1 || chr(1) || w2 AS item FROM pairs", "w1 || chr(1) || w2 AS item, (doc_id % 10)::INTEGER AS chunk FROM pairs")
PAIR_ORDER = "doc_id, sid, pos, dist"


def bucket_sql(stream: str, spec: SketchSpec, scale: str, order: str, chunked: bool) -> str:
    by, group = ("chunk, ", "chunk, true_n") if chunked else ("", "true_n")
    return f"""WITH {stream}, {text.sized(scale, planner.SCALES[scale], spec.d, chunked)},
truth AS (SELECT {by}item, sum(c)::BIGINT AS true_n FROM stream GROUP BY ALL), {estimates_sql(spec, 'truth', f'{by}item, true_n', order, chunked)},
m AS (SELECT {group}, count(*) AS n, avg(abs({ERR})) AS mre, avg(greatest({ERR}, 0)) AS oe, avg(least({ERR}, 0)) AS ue FROM est GROUP BY {group})
SELECT '{spec.method}' AS method, true_n, count(*) AS n_chunks, sum(n)::BIGINT AS n_items, round(avg(mre) + 1e-9, 6) AS mre, round(avg(oe) + 1e-9, 6) AS oe, round(avg(ue) + 1e-9, 6) AS ue FROM m GROUP BY true_n"""


#: name -> method and options; each over both scalings of the reference's sketch size.
INTRINSIC = {m: (m, {}) for m in METHODS} | {"row_signed_cu_bounded": ("row_signed_cu", {"signed_rule": "bounded"})}
for name, (method, options) in INTRINSIC.items():
    for scale in planner.SCALES:
        CATALOG[f"task_intrinsic_{name}{'' if scale == 'tokens' else '_by_types'}"] = (
            lambda s, d, method=method, scale=scale, options=options: P.intrinsic(docs(s, d), [method], scale=scale, **options),
            bucket_sql(CHUNKED, block_spec(method, **options), scale, PAIR_ORDER, True),
        )

# All ten methods on streams that are not text.
KEYS = {
    "part": ("lineitem", ["l_partkey"], ["l_orderkey", "l_linenumber", "l_partkey"]),
    "customer": ("orders", ["o_custkey"], ["o_orderkey"]),
    "event": ("events", ["user_id", "event_type"], ["event_id"]),
}
for kind, (name, keys, seq) in KEYS.items():
    stream = f"stream AS (SELECT {' || chr(58) || '.join(f'CAST({k} AS VARCHAR)' for k in keys)} AS item, 1::BIGINT AS c, {', '.join(seq)} FROM {name})"
    for method in METHODS:
        CATALOG[f"task_keys_{kind}_{method}"] = (
            lambda s, d, name=name, keys=keys, seq=seq, method=method: P.bucket_errors(P.all_estimates(key_stream(read_table(s, d, name), keys, seq=seq), [method], seq)),
            bucket_sql(stream, block_spec(method), "tokens", ", ".join(seq), False),
        )

RANK_KS = [100, 250, 500, 750, 1000, 1500, 2000]
for score, sql_score in (("pmi", PMI), ("llr", LLR)):
    for method in ("row_min", "row_min_cu", "row_signed_cu", "row_denoised_cu", "decay_linear_cu", "decay_sqrt_cu"):
        for marginals in ("pair", "word") if method == "row_min_cu" and score == "pmi" else ("pair",):
            approx = sql_score.replace("n_xy", "est")
            ends = "ends AS (SELECT w1 AS word FROM pairs UNION ALL SELECT w2 FROM pairs)" if marginals == "pair" else "ends AS (SELECT unnest(tokens) AS word FROM kept)"
            total = "(SELECT count(*) FROM pairs)" if marginals == "pair" else "(SELECT count(*) FROM ends)"
            sql = f"""WITH {STOPPED}, {text.pairs(7, False, 'kept')}, {text.sized('tokens', planner.SCALES['tokens'], 3)},
truth AS (SELECT item, w1, w2, sum(c)::BIGINT AS n_xy FROM stream GROUP BY ALL), {estimates_sql(block_spec(method), 'truth', 'item, w1, w2, n_xy', PAIR_ORDER)},
{ends}, margin AS (SELECT word, count(*) AS m FROM ends GROUP BY word),
b AS (SELECT item, est, n_xy, x.m AS n_x, y.m AS n_y, {total} AS n FROM est JOIN margin x ON x.word = w1 JOIN margin y ON y.word = w2),
e AS (SELECT item, row_number() OVER (ORDER BY round({sql_score}, 6) DESC, item) AS r1 FROM b),
a AS (SELECT item, row_number() OVER (ORDER BY round({approx}, 6) DESC, item) AS r2 FROM b{" WHERE est > 0" if score == "pmi" else ""}),
z AS (SELECT r1, r2 FROM e JOIN a USING (item))
SELECT k::INTEGER AS k, round((SELECT count(*) FROM z WHERE r1 <= k AND r2 <= k) / k::DOUBLE, 6) AS recall FROM (SELECT unnest({RANK_KS}) AS k)"""
            CATALOG[f"task_recall_{score}_{method}{'_word_marginals' if marginals == 'word' else ''}"] = (
                lambda s, d, method=method, score=score, marginals=marginals: P.ranking_recall(docs(s, d), method, score, RANK_KS, marginals=marginals),
                sql,
            )

EN = STOP_WORDS["en"]


def kept_sql(name: str, where: str) -> str:
    return f"{name} AS (SELECT doc_id, sid, list_filter(tokens, lambda t: NOT list_contains({EN!r}, t)) AS tokens FROM toks WHERE lang = 'en' AND {where})"


def instances_sql(strategies: list[str]) -> str:
    """CTEs to ``inst`` (strategy, inst_id, item_t, item_c), ``probes`` and the training ``stream``."""
    near = "near AS (SELECT md5(doc_id || ':' || sid || ':' || (i - 1)) AS inst_id, tokens[i] AS anchor, tokens[i + 1] AS truth FROM (SELECT doc_id, sid, tokens, unnest(range(1, len(tokens))) AS i FROM held) WHERE tokens[i] <> tokens[i + 1])"
    vocab = "ranked AS (SELECT word, n, row_number() OVER (ORDER BY n DESC, word) - 1 AS r, length(bin(n)) AS band, count(*) OVER () AS total FROM (SELECT word, count(*) AS n FROM (SELECT unnest(tokens) AS word FROM kept) GROUP BY word)), vocab AS (SELECT *, row_number() OVER (PARTITION BY band ORDER BY r) - 1 AS at, count(*) OVER (PARTITION BY band) AS band_size FROM ranked)"
    h = "('0x' || substr(inst_id, 1, 8))::BIGINT"
    pick = {
        "random": f"SELECT 'random' AS strategy, inst_id, anchor, truth, v.word AS confounder FROM near JOIN vocab v ON v.r = {h} % v.total",
        "buckets": f"SELECT 'buckets' AS strategy, inst_id, anchor, truth, v.word AS confounder FROM near JOIN vocab t ON t.word = truth JOIN vocab v ON v.band = t.band AND v.at = {h} % t.band_size",
        "neighbor": "SELECT 'neighbor' AS strategy, inst_id, anchor, truth, v.word AS confounder FROM near JOIN vocab t ON t.word = truth JOIN vocab v ON v.r = CASE WHEN t.r + 1 < t.total THEN t.r + 1 ELSE t.r - 1 END",
    }
    picks = " UNION ALL ".join(pick[x] for x in strategies)
    inst = f"inst AS (SELECT strategy, inst_id, least(anchor, truth) || chr(1) || greatest(anchor, truth) AS item_t, least(anchor, confounder) || chr(1) || greatest(anchor, confounder) AS item_c FROM ({picks}) WHERE confounder <> truth)"
    return f"{text.TOKENS}, {kept_sql('held', 'doc_id % 10 = 0')}, {kept_sql('kept', 'true')}, {kept_sql('train', 'doc_id % 10 <> 0')}, {near}, {vocab}, {inst}, {text.pairs(3, False, 'train')}, probes AS (SELECT item_t AS item FROM inst UNION SELECT item_c FROM inst)"


def method_sql(method: str, ratio: float, d: int = 3, order: str = PAIR_ORDER) -> str:
    """A query for (item, est) of ``probes`` over ``stream``."""
    if method == "exact":
        return "SELECT item, count(c)::DOUBLE AS est FROM probes LEFT JOIN stream USING (item) GROUP BY item"
    return f"WITH {text.sized('types', ratio, d)}, {estimates_sql(block_spec(method, d), 'probes', 'item', order)} SELECT item, est FROM est"


RIGHT = "CASE WHEN t.est > c.est THEN 1.0::DOUBLE WHEN t.est = c.est THEN 0.5 ELSE 0 END"


def pseudo_sql(strategy: str, method: str, ratio: float) -> str:
    return f"WITH {instances_sql([strategy])}, est AS ({method_sql(method, ratio)}) SELECT count(*) AS n, round(100 * avg({RIGHT}), 6) AS accuracy FROM inst JOIN est t ON t.item = item_t JOIN est c ON c.item = item_c"


def table_sql(right: str, by: str, methods: list[str], key: str) -> str:
    """From a query of (by, key, method, correct) to the table of accuracies and bootstrap p."""
    head = f"{by}, " if by else ""
    using = f"{head}method"
    h = lambda at: f"('0x' || substr(md5({key} || ':1'), {at}, 10))::BIGINT"
    weight = " + ".join(f"(u >= {x!r}::DOUBLE)::INTEGER" for x in POISSON)
    return f"""WITH chosen AS ({right}),
accuracy AS (SELECT {head}method, count(*) AS n, round(100 * avg(correct), 6) AS accuracy FROM chosen GROUP BY ALL),
gaps AS (SELECT {head}{key}, {h(1)} AS h1, {h(11)} AS h2, {', '.join(f"max(correct) FILTER (WHERE method = 'exact') - max(correct) FILTER (WHERE method = '{m}') AS g_{m}" for m in methods)} FROM chosen GROUP BY {head}{key}),
drawn AS (SELECT {head}rep, {', '.join(f'g_{m}' for m in methods)}, {weight} AS wt FROM (SELECT *, ((h1 + (rep + 1) * h2) % {(1 << 41) - 21})::DOUBLE / {float((1 << 41) - 21)}::DOUBLE AS u FROM gaps, (SELECT unnest(range({P.RESAMPLES})) AS rep))),
sums AS (SELECT {head}rep, {', '.join(f'sum(g_{m} * wt) / greatest(sum(wt), 1)::DOUBLE AS d_{m}' for m in methods)} FROM drawn GROUP BY {head}rep),
tests AS ({' UNION ALL '.join(f"SELECT {head}'{m}' AS method, least(1.0, 2 * least(avg((d_{m} <= 0)::INTEGER), avg((d_{m} >= 0)::INTEGER))) AS p FROM sums{' GROUP BY ' + by if by else ''}" for m in methods)})
SELECT {head}method, n, accuracy, round(coalesce(p, 1.0)::DOUBLE, 6) AS p FROM accuracy LEFT JOIN tests USING ({using})"""


def pseudo_table_sql(ratio: float) -> str:
    methods = ["exact", *P.TASK_METHODS]
    found = ", ".join(f"e_{m} AS ({method_sql(m, ratio)})" for m in methods)
    rows = " UNION ALL ".join(f"SELECT strategy, inst_id, '{m}' AS method, {RIGHT} AS correct FROM inst JOIN e_{m} t ON t.item = item_t JOIN e_{m} c ON c.item = item_c" for m in methods)
    return table_sql(f"WITH {instances_sql(P.STRATEGIES)}, {found} {rows}", "strategy", P.TASK_METHODS, "inst_id")


for strategy in P.STRATEGIES:
    for method in ("exact", "row_min", "row_min_cu"):
        CATALOG[f"task_pseudoword_{strategy}_{method}"] = (lambda s, d, strategy=strategy, method=method: P.pseudoword(docs(s, d), method, strategy), pseudo_sql(strategy, method, 2.1))
for ratio in P.PSEUDO_RATIOS:
    CATALOG[f"task_size_sweep_{str(ratio).replace('.', '_')}"] = (lambda s, d, ratio=ratio: P.pseudoword_table(docs(s, d), ratio), pseudo_table_sql(ratio))


def polarity_parts(half: bool) -> str:
    """CTEs to ``asked`` (word, gold, seed, polarity, item), ``probes``, ``kept`` and ``stream``."""
    only = "doc_id % 2 = 0" if half else "true"
    words = "each AS (SELECT k.doc_id, toxic, unnest(tokens) AS word FROM kept k JOIN labels USING (doc_id)), per AS (SELECT word, doc_id, count(*) AS n, max(toxic) AS toxic FROM each GROUP BY ALL), words AS (SELECT word, sum(n)::BIGINT AS n, count(*) AS docs, sum(toxic)::BIGINT AS toxic_docs FROM per GROUP BY word)"
    seeds = f"seeds AS (SELECT word, 1 AS polarity FROM (SELECT word FROM words WHERE toxic_docs = 0 ORDER BY docs DESC, n DESC, word LIMIT {P.SEEDS_A_SIDE}) UNION ALL SELECT unnest({P.NEGATIVE!r}), -1)"
    tests = f"rate AS (SELECT avg(toxic::DOUBLE) AS rate FROM documents JOIN labels USING (doc_id) WHERE lang = 'en' AND {only}), tests AS (SELECT word, CASE WHEN toxic_docs = 0 THEN 1 WHEN toxic_docs > 2 * rate * docs THEN -1 END AS gold FROM words, rate WHERE n >= 5 AND word NOT IN (SELECT word FROM seeds))"
    return f"{text.TOKENS}, {kept_sql('kept', only)}, {words}, {seeds}, {tests}, {text.pairs(7, False, 'kept')}, asked AS (SELECT t.word, gold, s.word AS seed, polarity, least(t.word, s.word) || chr(1) || greatest(t.word, s.word) AS item FROM tests t, seeds s WHERE gold IS NOT NULL), probes AS (SELECT DISTINCT item FROM asked)"


def scores_sql(half: bool, method: str, ratio: float, marginals: str = "word") -> str:
    """A query for (word, gold, so, n_evidence)."""
    ends = "SELECT unnest(tokens) AS word FROM kept" if marginals == "word" else "SELECT w1 AS word FROM pairs UNION ALL SELECT w2 FROM pairs"
    total = "sum(n)" if marginals == "word" else "sum(n) // 2"
    uni = f"uni AS (SELECT word, count(*) AS n FROM ({ends}) GROUP BY word), tot AS (SELECT ({total})::BIGINT AS total FROM uni)"
    score = "scored AS (SELECT a.word, gold, polarity, CASE WHEN est > 0 THEN ln(est * total / (u.n::DOUBLE * v.n)) END AS pmi FROM asked a JOIN est USING (item) JOIN uni u ON u.word = a.word JOIN uni v ON v.word = a.seed, tot)"
    return f"WITH {polarity_parts(half)}, est AS ({method_sql(method, ratio, 5)}), {uni}, {score} SELECT word, gold, round(coalesce(sum(pmi * polarity), 0), 6) AS so, count(pmi) AS n_evidence FROM scored GROUP BY ALL"


def polarity_sql(half: bool, method: str, ratio: float, marginals: str = "word") -> str:
    return f"SELECT count(*) AS n, round(100 * avg(((CASE WHEN so >= 0 THEN 1 ELSE -1 END) = gold)::INTEGER), 6) AS accuracy, count(*) FILTER (WHERE n_evidence = 0) AS n_no_evidence FROM ({scores_sql(half, method, ratio, marginals)})"


def polarity_table_sql(half: bool, ratio: float) -> str:
    rows = " UNION ALL ".join(f"SELECT word, '{m}' AS method, (CASE WHEN so >= 0 THEN 1 ELSE -1 END = gold)::INTEGER::DOUBLE AS correct FROM ({scores_sql(half, m, ratio)})" for m in ["exact", *P.TASK_METHODS])
    return table_sql(rows, "", P.TASK_METHODS, "word")


def half_of(s, d, part: str):
    return docs(s, d).where("doc_id % 2 = 0") if part == "half" else docs(s, d)


for part, ratio in P.POLARITY_RATIOS.items():
    for method in ("exact", "row_min", *P.TASK_METHODS):
        CATALOG[f"task_polarity_{part}_{method}"] = (lambda s, d, part=part, method=method, ratio=ratio: P.polarity(half_of(s, d, part), labels(s, d), method, ratio), polarity_sql(part == "half", method, ratio))
    CATALOG[f"task_polarity_table_{part}"] = (lambda s, d, part=part, ratio=ratio: P.polarity_table(half_of(s, d, part), labels(s, d), ratio), polarity_table_sql(part == "half", ratio))
CATALOG["task_polarity_half_exact_pair_marginals"] = (lambda s, d: P.polarity(half_of(s, d, "half"), labels(s, d), "exact", 10.5, "pair"), polarity_sql(True, "exact", 10.5, "pair"))

CATALOG["task_pair_frequencies"] = (
    lambda s, d: P.pair_frequencies(docs(s, d), labels(s, d)),
    " UNION ALL ".join(
        f"SELECT '{name}' AS task, n1, pairs, round(sum(pairs) OVER (ORDER BY n1) / (SELECT sum(pairs) FROM p)::DOUBLE, 6) AS share FROM (WITH n AS (WITH {parts} SELECT count(c) + 1 AS n1 FROM probes LEFT JOIN stream USING (item) GROUP BY item) SELECT n1, count(*) AS pairs FROM n GROUP BY n1) p".replace("(SELECT sum(pairs) FROM p)", "sum(pairs) OVER ()")
        for name, parts in (("pseudoword", instances_sql(P.STRATEGIES)), ("polarity", polarity_parts(False)))
    ),
)


def cosines_sql(method: str, score: str, ratio: float, marginals: str | None = None) -> str:
    """A query for (set_name, t1, t2, gold, cosine)."""
    marginals = marginals or {"pmi": "word", "llr": "pair"}[score]
    sides = {
        "pair": "per_ctx AS (SELECT ctx, count(*) AS n_y FROM stream GROUP BY ctx), per_term AS (SELECT term, count(*) AS n_x FROM stream GROUP BY term), tot AS (SELECT count(*) AS n FROM stream)",
        "word": "uni AS (SELECT word, count(*) AS n FROM (SELECT unnest(tokens) AS word FROM toks WHERE lang = 'en') GROUP BY word), per_term AS (SELECT word AS term, n AS n_x FROM uni), per_ctx AS (SELECT ctx, n AS n_y FROM (SELECT DISTINCT ctx, split_part(ctx, '@', 1) AS word FROM stream) JOIN uni USING (word)), tot AS (SELECT sum(n)::BIGINT AS n FROM uni)",
    }[marginals]
    formula = {"pmi": PMI, "llr": LLR}[score].replace("n_xy", "est")
    return f"""WITH {text.TOKENS}, {kept_sql('kept', 'true')},
each AS (SELECT doc_id, unnest(tokens) AS word FROM kept),
mid AS (SELECT word FROM each GROUP BY word HAVING count(*) BETWEEN 20 AND 500 ORDER BY md5(word), word LIMIT {P.TEST_WORDS}),
hold AS (SELECT DISTINCT doc_id, word FROM each WHERE word IN (SELECT word FROM mid)), sizes AS (SELECT word, count(*) AS m FROM hold GROUP BY word),
common AS (SELECT a.word AS t1, b.word AS t2, count(*) AS common FROM hold a JOIN hold b ON a.doc_id = b.doc_id AND a.word < b.word GROUP BY ALL),
gold AS (SELECT a.word AS t1, b.word AS t2, round(coalesce(common, 0) / (a.m + b.m - coalesce(common, 0))::DOUBLE, 9) AS gold FROM sizes a JOIN sizes b ON a.word < b.word LEFT JOIN common c ON c.t1 = a.word AND c.t2 = b.word),
tests AS (SELECT CASE WHEN p <= 203 THEN 'large' ELSE 'small' END AS set_name, t1, t2, gold FROM (SELECT *, row_number() OVER (ORDER BY md5(t1 || ':' || t2), t1, t2) AS p FROM gold) WHERE p <= 233),
terms AS (SELECT t1 AS term FROM tests UNION SELECT t2 FROM tests),
pos0 AS (SELECT doc_id, sid, tokens, unnest(range(1, len(tokens) + 1)) AS i FROM toks WHERE lang = 'en'),
stream AS (SELECT tokens[i] AS term, tokens[i + o] || '@' || o AS ctx, tokens[i] || chr(1) || tokens[i + o] || '@' || o AS item, 1::BIGINT AS c, doc_id, sid, i AS pos, o AS dist FROM pos0, (VALUES (-2), (-1), (1), (2)) t(o) WHERE i + o BETWEEN 1 AND len(tokens)),
wanted AS (SELECT DISTINCT item, term, ctx FROM stream WHERE term IN (SELECT term FROM terms)), probes AS (SELECT item FROM wanted),
est AS ({method_sql(method, ratio)}), {sides},
vec AS (SELECT term, ctx, round({formula}, 6) AS score FROM wanted JOIN est USING (item) JOIN per_term USING (term) JOIN per_ctx USING (ctx), tot WHERE est > 0),
best AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY term ORDER BY score DESC, ctx) AS rk FROM vec) WHERE rk <= 1000),
norms AS (SELECT term, sqrt(sum(score * score)) AS norm FROM best GROUP BY term),
dots AS (SELECT t.t1, t.t2, sum(a.score * b.score) AS dot FROM tests t JOIN best a ON a.term = t.t1 JOIN best b ON b.term = t.t2 AND b.ctx = a.ctx GROUP BY ALL)
SELECT set_name, t1, t2, gold, round(coalesce(CASE WHEN x.norm * y.norm > 0 THEN dot / (x.norm * y.norm) END, 0), 6) AS cosine FROM tests t LEFT JOIN dots USING (t1, t2) LEFT JOIN norms x ON x.term = t.t1 LEFT JOIN norms y ON y.term = t.t2"""


def rho_sql(cosines: str) -> str:
    """Rank correlations of a query of (score, method, set_name, gold, cosine)."""
    by = "score, method, set_name"
    return f"""WITH cos AS ({cosines}),
k AS (SELECT {by}, rank() OVER (PARTITION BY {by} ORDER BY cosine) + (count(*) OVER (PARTITION BY {by}, cosine) - 1) / 2.0::DOUBLE AS a, rank() OVER (PARTITION BY {by} ORDER BY gold) + (count(*) OVER (PARTITION BY {by}, gold) - 1) / 2.0::DOUBLE AS b FROM cos)
SELECT {by}, count(*) AS n, round(corr(a, b), 4) AS rho FROM k GROUP BY {by}"""


def marked(method: str, score: str, ratio: float, marginals: str | None = None) -> str:
    return f"SELECT '{score}' AS score, '{method}' AS method, * FROM ({cosines_sql(method, score, ratio, marginals)})"


for ratio in P.SIMILARITY_RATIOS:
    methods = ["exact", *P.TASK_METHODS]
    for score in ("pmi", "llr"):
        CATALOG[f"task_similarity_sweep_{score}_{str(ratio).replace('.', '_')}"] = (
            lambda s, d, ratio=ratio, score=score, methods=methods: P.similarity_table(docs(s, d), methods, [score], ratio),
            rho_sql(" UNION ALL ".join(marked(m, score, ratio) for m in methods)),
        )
for score in ("pmi", "llr"):
    CATALOG[f"task_similarity_{score}_row_min"] = (lambda s, d, score=score: P.similarity(docs(s, d), "row_min", score, 0.23), f"SELECT set_name, n, rho FROM ({rho_sql(marked('row_min', score, 0.23))})")
CATALOG["task_similarity_pmi_exact_pair_marginals"] = (lambda s, d: P.similarity(docs(s, d), "exact", "pmi", 0.23, marginals="pair"), f"SELECT set_name, n, rho FROM ({rho_sql(marked('exact', 'pmi', 0.23, 'pair'))})")
CATALOG["assoc_cosine_sparse"] = (lambda s, d: P.similarity_cosines(docs(s, d), ["exact"], ["pmi"], 0.23).select("set_name", "t1", "t2", "gold", "cosine"), cosines_sql("exact", "pmi", 0.23))


def rank_bootstrap_sql(cosines: str, resamples: int = 200) -> str:
    by = "score, method, set_name"
    h = lambda at: f"('0x' || substr(md5(t1 || ':' || t2 || ':1'), {at}, 10))::BIGINT"
    weight = " + ".join(f"(u >= {x!r}::DOUBLE)::INTEGER" for x in POISSON)
    return f"""WITH cos AS ({cosines}),
k AS (SELECT {by}, {h(1)} AS h1, {h(11)} AS h2, rank() OVER (PARTITION BY {by} ORDER BY cosine) + (count(*) OVER (PARTITION BY {by}, cosine) - 1) / 2.0::DOUBLE AS x, rank() OVER (PARTITION BY {by} ORDER BY gold) + (count(*) OVER (PARTITION BY {by}, gold) - 1) / 2.0::DOUBLE AS y FROM cos),
w AS (SELECT *, ({weight})::DOUBLE AS w FROM (SELECT *, ((h1 + (rep + 1) * h2) % {(1 << 41) - 21})::DOUBLE / {float((1 << 41) - 21)}::DOUBLE AS u FROM k, (SELECT unnest(range({resamples})) AS rep))),
s AS (SELECT {by}, rep, sum(w) AS n, sum(w * x) AS sx, sum(w * y) AS sy, sum(w * x * x) AS xx, sum(w * y * y) AS yy, sum(w * x * y) AS xy FROM w GROUP BY ALL),
r AS (SELECT {by}, rep, (n * xy - sx * sy) / sqrt(greatest((n * xx - sx * sx) * (n * yy - sy * sy), 1e-9)) AS rho FROM s),
g AS (SELECT a.score, a.method, a.set_name, a.rho - e.rho AS gap FROM r a JOIN r e USING (score, set_name, rep) WHERE a.method <> 'exact' AND e.method = 'exact')
SELECT {by}, round(least(1.0, 2 * least(avg((gap <= 0)::INTEGER), avg((gap >= 0)::INTEGER)))::DOUBLE, 6) AS p FROM g GROUP BY {by}"""


def similarity_bootstrap(s, d):
    """Whether the rank correlations of the three sketches differ from exact counts' beyond chance, at the middle size."""
    cos = P.similarity_cosines(docs(s, d), ["exact", *P.TASK_METHODS], ["pmi", "llr"], 0.23)
    return P.rank_bootstrap(cos).withColumn("p", F.round("p", 6))


CATALOG["task_similarity_bootstrap"] = (similarity_bootstrap, rank_bootstrap_sql(" UNION ALL ".join(marked(m, score, 0.23) for m in ["exact", *P.TASK_METHODS] for score in ("pmi", "llr"))))
