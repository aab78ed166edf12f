"""Queries of the corpus operators over whole tables, and their SQL where SQL can express them."""

from __future__ import annotations

from . import curve, langid, lines, neardup, neighbours, packing, pieces, quality_model, rules, tokens
from .common import documents


def _labels(spark, sf_dir):
    return spark.read.parquet(f"{sf_dir}/labels.parquet")


def queries() -> dict:
    return {
        "op1_packing": lambda s, d: packing.pack(documents(s, d)),
        "op2_sentencepiece": lambda s, d: pieces.encode_documents(documents(s, d)),
        "op3_quality_classifier": lambda s, d: quality_model.quality_scores(documents(s, d), _labels(s, d)),
        "op4_token_counts": lambda s, d: tokens.token_counts(documents(s, d)),
        "op5_neighbours": lambda s, d: neighbours.nearest(documents(s, d, "embeddings")),
        "op6_sharding": lambda s, d: curve.shard(documents(s, d)),
        "op7_line_dedup": lambda s, d: lines.digests(lines.dedup_lines(documents(s, d))),
        "op8_near_duplicates": lambda s, d: neardup.near_duplicates(documents(s, d)),
        "op9_quality_rules": lambda s, d: rules.quality_rules(documents(s, d)),
        "op10_language": lambda s, d: langid.languages(documents(s, d)),
    }


#: Line dedup is plain SQL: keys of trimmed lines, their documents, and the lines put together again.
LINE_SQL = """
WITH lines AS (
  SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line, unnest(range(len(string_split(coalesce(text, ''), chr(10))))) AS pos
  FROM documents),
keyed AS (
  SELECT *, translate(regexp_replace(line, '^[\\x20\\x09-\\x0D]+|[\\x20\\x09-\\x0D]+$', '', 'g'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS k FROM lines),
common AS (
  SELECT k, max(doc_id) AS keeper FROM keyed WHERE length(k) >= 20 GROUP BY k HAVING count(DISTINCT doc_id) >= 3),
marked AS (
  SELECT doc_id, pos, line, keeper IS NOT NULL AND keeper <> doc_id AS dropped FROM keyed LEFT JOIN common USING (k))
SELECT doc_id, count(*)::BIGINT AS n_lines, count(*) FILTER (WHERE dropped)::BIGINT AS n_dropped,
  sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT dropped), '')) AS kept_sha256
FROM marked GROUP BY doc_id
"""


def oracle_sql() -> dict[str, str]:
    return {"op7_line_dedup": LINE_SQL}
