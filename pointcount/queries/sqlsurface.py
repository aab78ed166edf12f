"""The SQL surface: functions and table functions registered for use in SQL text."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..sources.io import read_table
from ..spec import SketchSpec
from ..sqlapi import cu_estimate, register, sketch_header_row
from . import text
from .measures import LLR, MARGINS, PMI, pair_counts
from ..functions.association import pair_margins

CATALOG: dict = {}
_spec = SketchSpec("row_signed", 200, 5, 7)


def cells_in_sql(s, d):
    register(s)
    read_table(s, d, "part").createOrReplaceTempView("pc_part")
    return s.sql("SELECT item, inline(at) FROM (SELECT item, sketch_cells(item, 200, 5, 7) AS at FROM (SELECT CAST(p_partkey AS STRING) AS item FROM pc_part))")


CATALOG["sql_sketch_cells"] = (cells_in_sql, f"WITH p AS (SELECT CAST(p_partkey AS VARCHAR) AS item FROM part), h AS (SELECT item, {text.limbs()} FROM p) SELECT item, row::INTEGER AS row, col, sign::INTEGER AS sign FROM ({text.cells(_spec, 'h', 'item')})")


def build_in_sql(s, d, spec):
    register(s)
    read_table(s, d, "events").createOrReplaceTempView("pc_events")
    rows = "TABLE(SELECT CAST(event_id % 4 AS INT) AS shard, event_id AS seq, concat_ws(':', user_id, event_type) AS item, 1L AS c FROM pc_events) PARTITION BY shard ORDER BY (seq)"
    return s.sql(f"SELECT shard, row, col, val FROM build_sketch({rows}, '{spec.method}', {spec.w}, {spec.d}, {spec.seed})")


for spec in (SketchSpec("row_min_cu", 64, 3, 1), SketchSpec("decay_sqrt_cu", 32, 4, 5), SketchSpec("row_signed_cu", 48, 3, 2)):
    _grid = f"grid AS (SELECT shard, (i - 1) // {spec.width} AS row, (i - 1) % {spec.width} AS col, val FROM (SELECT shard, unnest(g) AS val, unnest(range(1, len(g) + 1)) AS i FROM folds) WHERE val <> 0)"
    CATALOG[f"sql_build_sketch{'' if spec.method == 'row_min_cu' else '_' + spec.method}"] = (
        lambda s, d, spec=spec: build_in_sql(s, d, spec),
        f"WITH {text.EVENT}, sized AS (SELECT 1::BIGINT AS parts), {text.folds(spec, 'stream', 'event_id', 'event_id % 4')}, {_grid} SELECT shard, row::INTEGER AS row, col, val FROM grid",
    )


def scores_in_sql(s, d):
    register(s)
    pair_margins(pair_counts(s, d, 3)).createOrReplaceTempView("pc_scored")
    return s.sql("SELECT w1, w2, round(pmi(n_xy, n_x, n_y, n), 6) AS pmi, round(llr(n_xy, n_x, n_y, n), 5) AS llr FROM pc_scored")


CATALOG["sql_scores"] = (scores_in_sql, MARGINS.replace("i + 7 - 1", "i + 3 - 1") + f" SELECT w1, w2, round({PMI}, 6) AS pmi, round({LLR}, 5) AS llr FROM scored")


def small_groups(s, d):
    """Conservative estimates of small groups by a grouped aggregate over arrays in Python."""
    e = read_table(s, d, "events").select("user_id", F.concat("event_type", F.lit("/"), F.col("event_id") % 7).alias("item"))
    return e.groupBy("user_id").agg(cu_estimate(F.col("item"), 8, 2).alias("est"))


_small = SketchSpec("row_min_cu", 8, 2, 1)
CATALOG["sql_grouped_estimate"] = (
    small_groups,
    f"WITH stream AS (SELECT user_id, event_type || '/' || (event_id % 7) AS item, count(*)::BIGINT AS c FROM events GROUP BY ALL), sized AS (SELECT 1::BIGINT AS parts), {text.folds(_small, 'stream', 'item', 'user_id')}, {text.fold_estimates(_small, 'stream', 'user_id, item', 'user_id')} SELECT user_id, max(est)::BIGINT AS est FROM est GROUP BY user_id",
)
CATALOG["sql_header"] = (
    sketch_header_row,
    "SELECT 'parts' AS sketch_id, 'row_min' AS method, 500 AS w, 3 AS d, 1 AS seed, 'limb' AS hash_family, 'token' AS update_mode, 'global' AS layout, 1 AS parts, 'jump' AS signed_rule, NULL::BOOLEAN AS cap_with_min, true AS dedupe_cells, NULL::BIGINT AS window_items, count(*) AS n_tokens, count(*) AS n_updates, 0::BIGINT AS windows_closed, 'lineitem' AS created_from FROM lineitem",
)
