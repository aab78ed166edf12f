"""Plans that must hold at any size: no Python in additive sketches, pushed filters, pruned columns, group limits."""

from pointcount.functions.association import top_contexts
from pointcount.operators.additive import build_additive
from pointcount.operators.algebra import build
from pointcount.operators.streams import key_stream, tokens, window_pairs
from pointcount.plans.tasks import PAIR_SEQ
from pointcount.spec import SketchSpec

SF = "/root/testdata/sf0.001"


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_additive_plan_is_jvm_only(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    text = plan(build_additive(window_pairs(tokens(docs.select("doc_id", "text")), 7), SketchSpec("row_min", 1000)).cells)
    assert "Python" not in text and "Arrow" not in text and "Cartesian" not in text
    assert text.count("Exchange") == 1 and "partial_sum" in text
    assert "n_chars" not in text and "source" not in text


def test_filters_reach_the_scan(spark):
    rows = spark.read.parquet(f"{SF}/lineitem.parquet").where("l_quantity > 49")
    text = plan(key_stream(rows, ["l_partkey"]))
    assert "GreaterThan(l_quantity" in text and "l_comment" not in text and "l_shipdate" not in text


def test_top_contexts_limit_before_the_shuffle(spark):
    rows = spark.createDataFrame([("a", "b@1", 1.0)], "term string, ctx string, score double")
    assert "WindowGroupLimit" in plan(top_contexts(rows, "score", 10))


def test_arrays_are_made_once(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text")
    text = plan(build_additive(window_pairs(tokens(docs), 7), SketchSpec("row_signed", 1000)).cells)
    assert text.count("md5") == 1 and text.count("regexp_extract_all") == 1


def test_presummed_items_make_their_cells_once(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text")
    text = plan(build_additive(window_pairs(tokens(docs), 7), SketchSpec("row_min", 1000, update_mode="type")).cells)
    assert "Python" not in text and text.count("Exchange") == 2 and text.index("Generate explode(at") < text.index("keys=[fp")


def test_ordered_build_spreads_hashing(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text")
    for spec in (SketchSpec("row_min_cu", 1000), SketchSpec.blocks("decay_linear_cu", 10_000)):
        text = plan(build(window_pairs(tokens(docs), 7), spec, PAIR_SEQ).cells)
        assert "Coalesce" not in text and text.count("Exchange") == 1
        assert text.index("MapInArrow") < text.index("Exchange") < text.index("md5")  # digests before the shuffle
