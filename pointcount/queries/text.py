"""SQL text shared by the twins: streams, hashes, grids, estimates and order-dependent folds."""

from __future__ import annotations

from ..functions.hashing import affine
from ..spec import SketchSpec

TOKENS = """
sent AS (SELECT doc_id, unnest(string_split_regex(lower(text), '[.!?\\n]+')) AS sentence, generate_subscripts(string_split_regex(lower(text), '[.!?\\n]+'), 1) - 1 AS sid, lang FROM documents),
toks AS (SELECT doc_id, sid, lang, regexp_extract_all(sentence, '\\p{L}+') AS tokens FROM sent WHERE regexp_matches(sentence, '\\p{L}'))"""


def pairs(size: int, ordered: bool = False, source: str = "toks") -> str:
    """CTEs ``pairs`` of a token CTE."""
    ends = "tokens[i] AS w1, tokens[j] AS w2" if ordered else "least(tokens[i], tokens[j]) AS w1, greatest(tokens[i], tokens[j]) AS w2"
    return f"""
pos1 AS (SELECT doc_id, sid, tokens, unnest(range(1, len(tokens) + 1)) AS i FROM {source}),
pos2 AS (SELECT doc_id, sid, tokens, i, unnest(range(i + 1, least(i + {size} - 1, len(tokens)) + 1)) AS j FROM pos1),
pairs AS (SELECT doc_id, sid, i - 1 AS pos, j - i AS dist, {ends}, 1::BIGINT AS c FROM pos2),
stream AS (SELECT *, w1 || chr(1) || w2 AS item FROM pairs)"""


PART = "stream AS (SELECT CAST(l_partkey AS VARCHAR) AS item, 1::BIGINT AS c FROM lineitem)"
EVENT = "stream AS (SELECT CAST(user_id AS VARCHAR) || ':' || event_type AS item, 1::BIGINT AS c, event_id FROM events)"


def limbs(item: str = "item") -> str:
    return ", ".join(f"('0x' || substr(md5({item}), {1 + 5 * i}, 5))::BIGINT AS l{i + 1}" for i in range(3))


def cells(spec: SketchSpec, source: str, keep: str, width: str | None = None) -> str:
    """Rows (keep, row, col, sign) of every cell of every row of ``source``, which has limbs."""
    out = []
    for k in range(spec.d):
        use = "flat" if spec.family == "flat" else "row"
        row = 0 if spec.family == "flat" else k
        sign = f"CASE WHEN {affine(spec.seed, 'sign', k)} % 2 = 0 THEN 1 ELSE -1 END" if spec.signed else "1"
        out.append(f"SELECT {keep}, {row} AS row, {affine(spec.seed, use, k)} % {width or spec.width} AS col, {sign} AS sign FROM {source}")
    joiner = " UNION " if spec.family == "flat" and spec.dedupe_cells else " UNION ALL "
    return joiner.join(out)


def grid(spec: SketchSpec, by: str = "", width: str | None = None) -> str:
    """CTEs from ``stream`` to ``grid`` (by, row, col, val); ``by`` is a list of columns with trailing comma."""
    return f"""
counts AS (SELECT {by} item, sum(c)::BIGINT AS true_n FROM stream GROUP BY ALL),
hashed AS (SELECT *, {limbs()} FROM counts),
addressed AS ({cells(spec, "hashed", f"{by} item, true_n", width)}),
grid AS (SELECT {by} row, col, sum(true_n * sign)::BIGINT AS val FROM addressed GROUP BY ALL)"""


def estimates(spec: SketchSpec, by: str = "", probes: str = "hashed", kept: str = "item, true_n", width: str | None = None) -> str:
    """CTE ``est`` (by, kept, est) of the hashed probes over ``grid``."""
    on = "USING (" + by + "row, col)"
    sums = f"sums AS (SELECT {by} row, sum(val)::BIGINT AS row_sum FROM grid GROUP BY ALL)"
    looked = f"looked AS (SELECT p.*, coalesce(val, 0) AS v FROM probed p LEFT JOIN grid {on})"
    probed = f"probed AS ({cells(spec, probes, f'{by} {kept}', width)})"
    if spec.query == "min":
        rule = "min(v)::DOUBLE"
        return f"{probed}, {looked}, est AS (SELECT {by} {kept}, {rule} AS est FROM looked GROUP BY ALL)"
    if spec.query == "signed":
        return f"{probed}, {looked}, est AS (SELECT {by} {kept}, median(v * sign)::DOUBLE AS est FROM looked GROUP BY ALL)"
    clean = f"median(v - (row_sum - v) / {f'({width} - 1)' if width else float(spec.width - 1)}::DOUBLE)"
    rule = f"least({clean}, min(v)::DOUBLE)" if spec.capped else clean
    return f"{probed}, {looked}, {sums}, est AS (SELECT {by} {kept}, {rule} AS est FROM looked JOIN sums USING ({by}row) GROUP BY ALL)"


def signs_of(spec: SketchSpec) -> str:
    return ", ".join(f"CASE WHEN {affine(spec.seed, 'sign', k)} % 2 = 0 THEN 1 ELSE -1 END AS s{k}" if spec.signed else f"1 AS s{k}" for k in range(spec.d))


def places(spec: SketchSpec, chunk: str = "0") -> str:
    """Columns shard, a0.. (places in a shard's list of counters, from 1) and s0.. of rows with limbs and ``parts``."""
    use = "flat" if spec.family == "flat" else "row"
    at = ", ".join(f"({affine(spec.seed, use, k)} % {spec.width} + {1 if use == 'flat' else k * spec.width + 1})::INTEGER AS a{k}" for k in range(spec.d))
    shard = f"{chunk} * parts + {affine(spec.seed, 'shard', 0)} % parts" if spec.layout == "sharded" else f"{chunk}"
    return f"({shard})::INTEGER AS shard, {at}, {signs_of(spec)}"


def folds(spec: SketchSpec, source: str, order: str, chunk: str = "0") -> str:
    """CTEs from an ordered source (item, c) and ``sized`` (parts) to ``folds`` (shard, g, n): each shard's updates are
    one ordered list, reduced to the list of its counters and the tokens so far."""
    d, size = spec.d, spec.width * (1 if spec.family == "flat" else spec.d)
    seen = [f"s.g[x.a{k}] * x.s{k}" if spec.signed else f"s.g[x.a{k}]" for k in range(d)]
    if spec.update == "raise_signed":
        a, b, c = (seen * 3)[:3]
        middle = f"greatest(least({a}, {b}), least(greatest({a}, {b}), {c}))" if d == 3 else f"list_sort([{', '.join(seen)}])[{d // 2 + 1}]"
        level = f"{middle} + x.c"
        to = f"least({level}, v * x.s# + x.c)" if spec.signed_rule == "bounded" else level
        whens = " ".join(f"WHEN i = x.a{k} THEN CASE WHEN v * x.s{k} < {level} THEN x.s{k} * ({to.replace('#', str(k))}) ELSE v END" for k in range(d))
        new = f"CASE {whens} ELSE v END"
    else:
        new = f"CASE WHEN {' OR '.join(f'i = x.a{k}' for k in range(d))} THEN greatest(v, least({', '.join(seen)}) + x.c) ELSE v END"
    lifted = f"list_transform(s.g, lambda v, i: ({new})::BIGINT)"
    if spec.update.startswith("decay"):
        t = f"((s.n + x.c) // {spec.window})"
        most = t if spec.update == "decay_linear" else f"ceil(sqrt({t}))"
        lifted = f"CASE WHEN {t} > s.n // {spec.window} THEN list_transform({lifted}, lambda v: CASE WHEN v > 0 AND v <= {most} THEN v - 1 ELSE v END) ELSE {lifted} END"
    blank = ", ".join(f"a{k} := 0, s{k} := 1" for k in range(d))
    own = ", ".join(f"a{k} := a{k}, s{k} := s{k}" for k in range(d))
    return f"""
placed AS (SELECT *, {places(spec, chunk)} FROM (SELECT *, {limbs()} FROM {source}), sized),
lists AS (SELECT shard, list(struct_pack(c := c, {own}, n := 0::BIGINT, g := NULL::BIGINT[]) ORDER BY {order}) AS u FROM placed GROUP BY shard),
folds AS (SELECT shard, r.g AS g, r.n AS n FROM (SELECT shard, list_reduce(u,
  lambda s, x: struct_pack(c := 0::BIGINT, {blank}, n := s.n + x.c, g := {lifted}),
  struct_pack(c := 0::BIGINT, {blank}, n := 0::BIGINT, g := list_transform(range({size}), lambda v: 0::BIGINT))) AS r FROM lists))"""


def fold_estimates(spec: SketchSpec, probes: str = "probes", kept: str = "item", chunk: str = "0") -> str:
    """CTE ``est`` (kept, est) of the probes (item and kept columns) over ``folds``."""
    value = [f"coalesce(g[a{k}], 0) * s{k}" for k in range(spec.d)]
    least = f"least({', '.join(value)})::DOUBLE"
    if spec.query == "min":
        rule = least
    elif spec.query == "signed":
        rule = f"list_aggregate([{', '.join(value)}], 'median')::DOUBLE"
    else:
        total = [f"coalesce(list_sum(g[{k * spec.width + 1}:{(k + 1) * spec.width}]), 0)" for k in range(spec.d)]
        sums = ", ".join(f"{x}::DOUBLE AS t{k}" for k, x in enumerate(total))
        rule = "list_aggregate([" + ", ".join(f"{v} - (coalesce(t{k}, 0) - {v}) / {float(spec.width - 1)}::DOUBLE" for k, v in enumerate(value)) + "], 'median')"
        rule = f"least({rule}, {least})" if spec.capped else rule
        return f"asked AS (SELECT *, {places(spec, chunk)} FROM (SELECT *, {limbs()} FROM {probes}), sized), summed AS (SELECT *, {sums} FROM folds), est AS (SELECT {kept}, {rule} AS est FROM asked LEFT JOIN summed USING (shard))"
    return f"asked AS (SELECT *, {places(spec, chunk)} FROM (SELECT *, {limbs()} FROM {probes}), sized), est AS (SELECT {kept}, {rule} AS est FROM asked LEFT JOIN folds USING (shard))"


def folded(spec: SketchSpec, ordered: str, order: str) -> str:
    """CTEs from an ordered source (item, c) to ``folds`` and ``grid`` (shard, row, col, val)."""
    flat = spec.family == "flat"
    row = "0" if flat else f"(i - 1) // {spec.width}"
    return f"""
sized AS (SELECT {spec.parts}::BIGINT AS parts), {folds(spec, ordered, order)},
grid AS (SELECT shard, {row} AS row, (i - 1) % {spec.width} AS col, val FROM (SELECT shard, unnest(g) AS val, unnest(range(1, len(g) + 1)) AS i FROM folds) WHERE val <> 0)"""


def sized(scale: str, ratio: float, d: int, chunked: bool = False, source: str = "stream", block: int = 64) -> str:
    """CTEs ``prof`` and ``sized`` (parts): as many shards of ``block`` columns as the planner takes for the stream."""
    chunk, chunks = ("chunk, ", "count(DISTINCT chunk)") if chunked else ("", "1")
    return f"""
prof AS (SELECT sum(n)::BIGINT AS tokens, count(*) AS types, {chunks} AS chunks FROM (SELECT {chunk}item, sum(c) AS n FROM {source} GROUP BY ALL)),
sized AS (SELECT greatest(1, floor({ratio!r}::DOUBLE * {scale} / chunks / {d * block} + 0.5))::BIGINT AS parts FROM prof)"""


#: Width of an additive grid of the same size as ``sized`` shards.
WIDTH = "(SELECT parts * 64 FROM sized)"
