"""A sample of registered queries against their SQL twins on the smallest tables, types included."""

import duckdb
import pytest

from pointcount.queries import catalog

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
NAMES = ["stream_pairs_w3", "stream_contexts", "hash_row_hash", "sketch_row_signed", "est_row_denoised", "est_row_min_broadcast_sketch", "cu_row_min", "cu_row_signed_jump", "cu_decay_sqrt", "measure_mre_row_min", "measure_bootstrap", "assoc_llr", "algebra_combine_row_min", "algebra_range_count", "sql_build_sketch", "live_tumbling", "live_conservative", "rel_join_asof", "rel_join_range", "task_pseudoword_buckets_row_min", "task_polarity_all_exact", "task_intrinsic_decay_linear_cu", "task_recall_pmi_row_denoised_cu", "task_keys_event_flat_min_cu", "cu_row_signed_bounded_combine", "cu_decay_sqrt_sharded", "live_conservative_decay_linear", "live_late_data", "measure_builtin_sketch", "algebra_append_cu_decay_sqrt", "sql_build_sketch_row_signed_cu", "rel_sketch_store_append"]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return con


def rows(values):
    fix = lambda v: round(float(v), 5) + 0.0 if isinstance(v, (int, float)) and not isinstance(v, bool) else str(v)
    return sorted((tuple(fix(v) for v in r) for r in values), key=str)


@pytest.mark.parametrize("name", NAMES)
def test_twin(spark, duck, name):
    fn, sql = catalog()[name]
    df = fn(spark, SF)
    columns = sorted(df.columns)
    got = rows(tuple(r[c] for c in columns) for r in df.collect())
    want = rows(duck.execute(f"select {', '.join(columns)} from ({sql})").fetchall())
    assert got == want and got


def test_catalog_is_whole():
    entries = catalog()
    assert len(entries) > 200 and sum(1 for _, sql in entries.values() if sql) > 140
