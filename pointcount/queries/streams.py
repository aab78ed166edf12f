"""Streams, hashes and exact counts."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import hashing
from ..operators import exact, streams
from ..sources.io import EVENT_PROPS, read_table
from ..spec import SketchSpec
from . import text

CATALOG: dict = {}
EN_STOP = streams.STOP_WORDS["en"]


def docs(spark, d):
    return read_table(spark, d, "documents").select("doc_id", "text", "lang")


def kept_tokens(spark, d):
    """English tokens without stop words."""
    return streams.drop_stop(streams.tokens(docs(spark, d).where("lang = 'en'")), EN_STOP)


STOPPED = f"{text.TOKENS}, kept AS (SELECT doc_id, sid, list_filter(tokens, lambda t: NOT list_contains({EN_STOP!r}, t)) AS tokens FROM toks WHERE lang = 'en')"


def part_stream(spark, d):
    return streams.key_stream(read_table(spark, d, "lineitem"), ["l_partkey"])


def event_items(spark, d):
    return streams.key_stream(read_table(spark, d, "events"), ["user_id", "event_type"], seq=["event_id"])


def pair_stream(spark, d, size=7):
    return streams.window_pairs(streams.tokens(docs(spark, d)), size)


CATALOG["stream_sentences"] = (
    lambda s, d: streams.sentences(docs(s, d)).where("sentence rlike '\\\\p{L}'").groupBy("doc_id").agg(F.count(F.lit(1)).alias("n"), F.sum(F.length("sentence")).alias("chars")),
    f"WITH {text.TOKENS} SELECT doc_id, count(*) AS n, sum(length(sentence))::BIGINT AS chars FROM sent WHERE regexp_matches(sentence, '\\p{{L}}') GROUP BY doc_id",
)
CATALOG["stream_tokens"] = (
    lambda s, d: streams.tokens(docs(s, d)).select("doc_id", "sid", F.size("tokens").alias("n"), F.concat_ws(" ", "tokens").alias("joined")),
    f"WITH {text.TOKENS} SELECT doc_id, sid::INTEGER AS sid, len(tokens)::INTEGER AS n, array_to_string(tokens, ' ') AS joined FROM toks",
)
CATALOG["stream_tokens_no_stop"] = (
    lambda s, d: kept_tokens(s, d).groupBy("doc_id").agg(F.sum(F.size("tokens")).alias("n")),
    f"WITH {STOPPED} SELECT doc_id, sum(len(tokens))::BIGINT AS n FROM kept GROUP BY doc_id",
)
for size in (3, 7):
    CATALOG[f"stream_pairs_w{size}"] = (
        lambda s, d, size=size: exact.exact_counts(pair_stream(s, d, size)),
        f"WITH {text.TOKENS}, {text.pairs(size)} SELECT item, sum(c)::BIGINT AS true_n FROM stream GROUP BY item",
    )
CATALOG["stream_pairs_ordered"] = (
    lambda s, d: exact.exact_counts(streams.window_pairs(kept_tokens(s, d), 3, ordered=True)),
    f"WITH {STOPPED}, {text.pairs(3, True, 'kept')} SELECT item, sum(c)::BIGINT AS true_n FROM stream GROUP BY item",
)
CATALOG["stream_pairs_inclusive"] = (
    lambda s, d: streams.window_pairs(streams.tokens(docs(s, d)), 3, inclusive=True).groupBy("dist").agg(F.count(F.lit(1)).alias("n")),
    f"WITH {text.TOKENS}, {text.pairs(4)} SELECT dist::INTEGER AS dist, count(*) AS n FROM stream GROUP BY dist",
)
CONTEXTS = """
pos0 AS (SELECT doc_id, sid, tokens, unnest(range(1, len(tokens) + 1)) AS i FROM toks),
ctxs AS (SELECT tokens[i] AS term, tokens[i + o] || '@' || o AS ctx, 1::BIGINT AS c FROM pos0, (VALUES (-2), (-1), (1), (2)) t(o) WHERE i + o BETWEEN 1 AND len(tokens))"""
CATALOG["stream_contexts"] = (
    lambda s, d: streams.contexts(streams.tokens(docs(s, d))).groupBy("term", "ctx").agg(F.sum("c").alias("n")),
    f"WITH {text.TOKENS}, {CONTEXTS} SELECT term, ctx, sum(c)::BIGINT AS n FROM ctxs GROUP BY ALL",
)
CATALOG["stream_chunks"] = (
    lambda s, d: streams.chunk(pair_stream(s, d)).groupBy("chunk").agg(F.count(F.lit(1)).alias("tokens"), F.countDistinct("item").alias("types")),
    f"WITH {text.TOKENS}, {text.pairs(7)} SELECT (doc_id % 10)::INTEGER AS chunk, count(*) AS tokens, count(DISTINCT item) AS types FROM stream GROUP BY 1",
)
CATALOG["stream_page_text"] = (
    lambda s, d: streams.page_text(read_table(s, d, "pages").select("page_id", "html")),
    r"""SELECT page_id, trim(regexp_replace(replace(replace(replace(replace(replace(regexp_replace(regexp_replace(html, '<(script|style)[^>]*>.*?</(script|style)>', ' ', 'gsi'), '<[^>]*>', ' ', 'g'), '&lt;', '<'), '&gt;', '>'), '&quot;', '"'), '&nbsp;', ' '), '&amp;', '&'), '[ \t\r\n]+', ' ', 'g')) AS text FROM pages""",
)
CATALOG["stream_presum"] = (
    lambda s, d: streams.presum(streams.chunk(pair_stream(s, d, 3)).withColumnRenamed("chunk", "epoch"), ["epoch", "item"]),
    f"WITH {text.TOKENS}, {text.pairs(3)} SELECT (doc_id % 10)::INTEGER AS epoch, item, sum(c)::BIGINT AS c FROM stream GROUP BY ALL",
)
CATALOG["stream_key_part"] = (
    lambda s, d: exact.exact_counts(part_stream(s, d)),
    f"WITH {text.PART} SELECT item, sum(c)::BIGINT AS true_n FROM stream GROUP BY item",
)
CATALOG["stream_key_part_supp"] = (
    lambda s, d: exact.exact_counts(streams.key_stream(read_table(s, d, "lineitem"), ["l_partkey", "l_suppkey"], "l_quantity")),
    "SELECT l_partkey || ':' || l_suppkey AS item, sum(CAST(l_quantity AS BIGINT))::BIGINT AS true_n FROM lineitem GROUP BY 1",
)
CATALOG["stream_json_key"] = (
    lambda s, d: exact.exact_counts(streams.key_stream(read_table(s, d, "events").withColumn("k", F.from_json("props", EVENT_PROPS)["k"]), ["k"])),
    "SELECT CAST(json_extract_string(props, '$.k') AS VARCHAR) AS item, count(*) AS true_n FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL GROUP BY 1",
)
CATALOG["stream_word_counts"] = (
    lambda s, d: streams.word_counts(streams.tokens(docs(s, d))),
    f"WITH {text.TOKENS} SELECT word, count(*) AS n FROM (SELECT unnest(tokens) AS word FROM toks) GROUP BY word",
)
CATALOG["stream_turns"] = (
    lambda s, d: streams.word_counts(streams.tokens(read_table(s, d, "conversations").select(F.col("conv_id").alias("doc_id"), "turn", "text"))),
    "WITH t AS (SELECT unnest(string_split_regex(lower(text), '[.!?\\n]+')) AS sentence FROM conversations) SELECT word, count(*) AS n FROM (SELECT unnest(regexp_extract_all(sentence, '\\p{L}+')) AS word FROM t) GROUP BY word",
)

PARTS = "WITH p AS (SELECT CAST(p_partkey AS VARCHAR) AS item FROM part), h AS (SELECT item, " + text.limbs() + " FROM p) "


def part_items(s, d):
    return read_table(s, d, "part").select(F.col("p_partkey").cast("string").alias("item"))


R, FL, SG = SketchSpec("row_min", 1000), SketchSpec("flat_min", 1000), SketchSpec("row_signed", 1000)
CATALOG["hash_limbs"] = (lambda s, d: hashing.with_limbs(part_items(s, d)), PARTS + "SELECT * FROM h")
for name, spec, fn, use, mod in (("row_hash", R, hashing.row_hash, "row", R.width), ("flat_hash", FL, hashing.flat_hash, "flat", FL.width)):
    CATALOG[f"hash_{name}"] = (
        lambda s, d, spec=spec, fn=fn: hashing.with_fingerprint(part_items(s, d), spec).select("item", *[fn(k, spec).alias(f"h{k}") for k in range(3)]),
        PARTS + "SELECT item, " + ", ".join(f"{hashing.affine(1, use, k)} % {mod} AS h{k}" for k in range(3)) + " FROM h",
    )
CATALOG["hash_sign"] = (
    lambda s, d: hashing.with_fingerprint(part_items(s, d), SG).select("item", *[hashing.sign_hash(k, SG).alias(f"g{k}") for k in range(3)]),
    PARTS + "SELECT item, " + ", ".join(f"CASE WHEN {hashing.affine(1, 'sign', k)} % 2 = 0 THEN 1 ELSE -1 END AS g{k}" for k in range(3)) + " FROM h",
)
CATALOG["exact_probes_only"] = (
    lambda s, d: exact.exact_counts_for(part_stream(s, d), part_items(s, d)),
    "SELECT CAST(p_partkey AS VARCHAR) AS item, count(l_partkey)::BIGINT AS true_n FROM part LEFT JOIN lineitem ON p_partkey = l_partkey GROUP BY 1",
)
CATALOG["exact_pairs_no_stop"] = (
    lambda s, d: exact.exact_counts(streams.window_pairs(kept_tokens(s, d), 7)),
    f"WITH {STOPPED}, {text.pairs(7, False, 'kept')} SELECT item, sum(c)::BIGINT AS true_n FROM stream GROUP BY item",
)
