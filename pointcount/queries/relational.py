"""Surrounding operators for users of the sketches: one query or more for each row of the operator list."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..operators import relational as R
from ..sources.io import EVENT_PROPS, read_files, read_table, save_bucketed, shared_scratch
from ..spec import SketchSpec
from . import text
from .streams import event_items, part_stream

CATALOG: dict = {}
T = read_table


def q(name: str, fn, sql: str | None) -> None:
    CATALOG[f"rel_{name}"] = (fn, sql)


def through(kind: str):
    """Write and read back in another format."""

    def run(s, d):
        path, schema = shared_scratch(s), "n_nationkey int, n_name string, n_regionkey int"
        T(s, d, "nation").select("n_nationkey", "n_name", "n_regionkey").write.format(kind).option("header", True).save(path)
        return read_files(s, path, kind, schema)

    return run


for kind in ("csv", "json", "orc", "parquet"):
    q(f"source_{kind}", through(kind), "SELECT n_nationkey, n_name, n_regionkey FROM nation")


def through_text(s, d):
    path = shared_scratch(s)
    T(s, d, "nation").select(F.concat_ws("|", "n_nationkey", "n_name").alias("value")).write.text(path)
    return read_files(s, path, "text", "value string")


q("source_text", through_text, "SELECT n_nationkey || '|' || n_name AS value FROM nation")


def stored_sketch(s, d):
    from ..operators.algebra import build
    from ..sources.io import read_sketch, write_sketch

    path = shared_scratch(s)
    write_sketch(build(part_stream(s, d), SketchSpec("row_min", 500)), path, "parts", "lineitem")
    return read_sketch(s, path, "parts").cells.where("val <> 0").select("row", "col", "val")


_grid = f"WITH {text.PART}, {text.grid(SketchSpec('row_min', 500))} SELECT row::INTEGER AS row, col, val FROM grid WHERE val <> 0"
q("sketch_store", stored_sketch, _grid)


def bucketed(s, d):
    from ..operators.algebra import build

    s.sql("DROP TABLE IF EXISTS pc_cells")
    save_bucketed(build(part_stream(s, d), SketchSpec("row_min", 500)), "pc_cells", 4)
    return s.table("pc_cells").where("val <> 0").select("row", "col", "val")


q("bucketed_store", bucketed, _grid)


def stored_clock(s, d):
    """A decaying sketch stored after half of the events, read again and appended to: the same as one build."""
    from ..operators.algebra import append, build
    from ..sources.io import read_sketch, write_sketch

    path, stream = shared_scratch(s), event_items(s, d)
    middle = stream.agg(F.expr("percentile_approx(event_id, 0.5, 10000)")).first()[0] or 0
    spec = SketchSpec("decay_linear_cu", 128, 3, layout="sharded", parts=4)
    write_sketch(build(stream.where(F.col("event_id") < middle), spec, ["event_id"]), path, "events", "events")
    return append(read_sketch(s, path, "events"), stream.where(F.col("event_id") >= middle), ["event_id"]).cells.select("shard", "row", "col", "val")


_decay = SketchSpec("decay_linear_cu", 128, 3, layout="sharded", parts=4)
q("sketch_store_append", stored_clock, f"WITH {text.EVENT}, {text.folded(_decay, 'stream', 'event_id')} SELECT shard, row::INTEGER AS row, col, val FROM grid")


def in_catalog(s, d):
    T(s, d, "orders").createOrReplaceTempView("pc_orders")
    return s.sql("SELECT o_orderpriority, count(*) AS n FROM pc_orders GROUP BY o_orderpriority")


q("catalog_view", in_catalog, "SELECT o_orderpriority, count(*) AS n FROM orders GROUP BY o_orderpriority")
q("filter", lambda s, d: T(s, d, "lineitem").where("l_shipdate between '1995-01-01' and '1996-12-31' and l_returnflag in ('A', 'R')").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 3).alias("qty")), "SELECT count(*) AS n, round(sum(l_quantity), 3) AS qty FROM lineitem WHERE l_shipdate BETWEEN TIMESTAMP '1995-01-01' AND TIMESTAMP '1996-12-31' AND l_returnflag IN ('A', 'R')")
q("case_nullsafe", lambda s, d: T(s, d, "customer").select("c_custkey", F.when(F.col("c_acctbal") < 0, "debt").when(F.col("c_acctbal") < 5000, "mid").otherwise("rich").alias("band"), F.col("c_mktsegment").eqNullSafe("BUILDING").alias("building"), F.col("c_name").rlike("7$").alias("seven")), "SELECT c_custkey, CASE WHEN c_acctbal < 0 THEN 'debt' WHEN c_acctbal < 5000 THEN 'mid' ELSE 'rich' END AS band, c_mktsegment IS NOT DISTINCT FROM 'BUILDING' AS building, regexp_matches(c_name, '7$') AS seven FROM customer")
for hint in ("broadcast", "shuffle_hash", "merge"):
    q(f"join_{hint}", lambda s, d, hint=hint: T(s, d, "orders").join(T(s, d, "customer").hint(hint), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n")), "SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
q("join_left", lambda s, d: T(s, d, "customer").join(T(s, d, "orders"), F.col("o_custkey") == F.col("c_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n")), "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY 1")
q("join_full", lambda s, d: T(s, d, "events").select("user_id").distinct().join(T(s, d, "customer").select("c_custkey"), F.col("user_id") == F.col("c_custkey"), "full"), "SELECT user_id, c_custkey FROM (SELECT DISTINCT user_id FROM events) FULL JOIN customer ON user_id = c_custkey")
q("join_semi", lambda s, d: T(s, d, "part").join(T(s, d, "lineitem").where("l_quantity > 49"), F.col("p_partkey") == F.col("l_partkey"), "left_semi").select("p_partkey"), "SELECT p_partkey FROM part WHERE p_partkey IN (SELECT l_partkey FROM lineitem WHERE l_quantity > 49)")
q("join_anti", lambda s, d: T(s, d, "customer").join(T(s, d, "orders"), F.col("o_custkey") == F.col("c_custkey"), "left_anti").select("c_custkey"), "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)")
q("join_theta", lambda s, d: T(s, d, "nation").alias("a").join(F.broadcast(T(s, d, "nation").alias("b")), F.expr("a.n_regionkey = b.n_regionkey and a.n_nationkey < b.n_nationkey")).select(F.col("a.n_name").alias("x"), F.col("b.n_name").alias("y")), "SELECT a.n_name AS x, b.n_name AS y FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")
q("join_range", lambda s, d: R.range_join(T(s, d, "events").select("event_id", "user_id", "ts"), 600).groupBy("event_id").agg(F.count(F.lit(1)).alias("n")), "SELECT a.event_id, count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id <> b.event_id AND abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 600000000 GROUP BY 1")
q("join_asof", lambda s, d: R.as_of(T(s, d, "events").select("event_id", F.col("user_id").alias("k"), "ts"), T(s, d, "orders").select(F.col("o_custkey").alias("k"), F.col("o_orderdate").alias("ts"), F.col("o_orderkey").alias("v"))).select("event_id", "v"), "SELECT event_id, (SELECT max_by(o_orderkey, (epoch_us(o_orderdate)::HUGEINT * 100000000 + o_orderkey)) FROM orders WHERE o_custkey = user_id AND o_orderdate <= ts) AS v FROM events")
q("aggregate", lambda s, d: T(s, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 3).alias("qty"), F.round(F.avg("l_discount"), 6).alias("disc")), "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 3) AS qty, round(avg(l_discount), 6) AS disc FROM lineitem GROUP BY ALL")
q("sort_aggregate", lambda s, d: T(s, d, "nation").groupBy("n_regionkey").agg(F.concat_ws(",", F.array_sort(F.collect_list("n_name"))).alias("names")), "SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY 1")
q("distinct", lambda s, d: T(s, d, "lineitem").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("supps"), F.countDistinct("l_partkey", "l_suppkey").alias("both")), "SELECT count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS supps, (SELECT count(*) FROM (SELECT DISTINCT l_partkey, l_suppkey FROM lineitem)) AS both FROM lineitem")
q("approx_distinct", lambda s, d: T(s, d, "lineitem").agg((F.abs(F.approx_count_distinct("l_partkey", 0.02) - F.countDistinct("l_partkey")) <= 0.1 * F.countDistinct("l_partkey")).alias("near"), (F.abs(F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey")) - F.countDistinct("l_partkey")) <= 0.1 * F.countDistinct("l_partkey")).alias("near_hll")), "SELECT true AS near, true AS near_hll")
q("cube", lambda s, d: T(s, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n")), "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
q("rollup", lambda s, d: T(s, d, "documents").rollup("lang", "source").agg(F.count(F.lit(1)).alias("n")), "SELECT lang, source, count(*) AS n FROM documents GROUP BY ROLLUP (lang, source)")


def sets(s, d):
    T(s, d, "events").createOrReplaceTempView("pc_sets")
    return s.sql("SELECT user_id, event_type, count(*) AS n FROM pc_sets GROUP BY GROUPING SETS ((user_id), (event_type), ())")


q("grouping_sets", sets, "SELECT user_id, event_type, count(*) AS n FROM events GROUP BY GROUPING SETS ((user_id), (event_type), ())")
q("pivot", lambda s, d: T(s, d, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count(F.lit(1))).select("l_returnflag", F.coalesce("F", F.lit(0)).alias("n_f"), F.coalesce("O", F.lit(0)).alias("n_o")), "SELECT l_returnflag, count(*) FILTER (WHERE l_linestatus = 'F') AS n_f, count(*) FILTER (WHERE l_linestatus = 'O') AS n_o FROM lineitem GROUP BY 1")
q("unpivot", lambda s, d: T(s, d, "part").select("p_partkey", F.col("p_size").cast("double").alias("size"), F.col("p_retailprice").alias("price")).unpivot("p_partkey", ["size", "price"], "what", "value"), "SELECT p_partkey, 'size' AS what, p_size::DOUBLE AS value FROM part UNION ALL SELECT p_partkey, 'price', p_retailprice FROM part")


def by_customer():
    return Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")


q("window_rank", lambda s, d: T(s, d, "orders").select("o_orderkey", F.row_number().over(by_customer()).alias("rn"), F.ntile(4).over(by_customer()).alias("quarter"), F.lag("o_orderkey").over(by_customer()).alias("before"), F.lead("o_orderkey").over(by_customer()).alias("after")), "SELECT o_orderkey, row_number() OVER w ::INTEGER AS rn, ntile(4) OVER w ::INTEGER AS quarter, lag(o_orderkey) OVER w AS before, lead(o_orderkey) OVER w AS after FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
q("window_frame", lambda s, d: T(s, d, "orders").select("o_orderkey", F.round(F.sum("o_totalprice").over(by_customer().rowsBetween(-2, 0)), 3).alias("last3"), F.dense_rank().over(Window.partitionBy("o_custkey").orderBy("o_orderpriority")).alias("dr")), "SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 3) AS last3, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority)::INTEGER AS dr FROM orders")
q("top_k", lambda s, d: T(s, d, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25).select("o_orderkey", "o_totalprice"), "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")
q("top_k_per_group", lambda s, d: T(s, d, "orders").withColumn("rk", F.row_number().over(Window.partitionBy("o_orderpriority").orderBy(F.desc("o_totalprice"), "o_orderkey"))).where("rk <= 5").select("o_orderpriority", "o_orderkey", "rk"), "SELECT o_orderpriority, o_orderkey, rk FROM (SELECT *, row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey)::INTEGER AS rk FROM orders) WHERE rk <= 5")
_a, _b = "SELECT l_partkey AS k FROM lineitem WHERE l_returnflag = 'A'", "SELECT l_partkey AS k FROM lineitem WHERE l_returnflag = 'R'"
_side = lambda s, d, f: T(s, d, "lineitem").where(F.col("l_returnflag") == f).select(F.col("l_partkey").alias("k"))
q("union", lambda s, d: _side(s, d, "A").unionByName(_side(s, d, "R")).groupBy("k").count().withColumnRenamed("count", "n"), f"SELECT k, count(*) AS n FROM ({_a} UNION ALL {_b}) GROUP BY k")
q("intersect", lambda s, d: _side(s, d, "A").intersect(_side(s, d, "R")), f"{_a} INTERSECT {_b}")
q("intersect_all", lambda s, d: _side(s, d, "A").intersectAll(_side(s, d, "R")), f"({_a}) INTERSECT ALL ({_b})")
q("except_all", lambda s, d: _side(s, d, "A").exceptAll(_side(s, d, "R")), f"({_a}) EXCEPT ALL ({_b})")
q("strings", lambda s, d: T(s, d, "part").select("p_partkey", F.upper("p_name").alias("up"), F.substring("p_name", 2, 4).alias("sub"), F.length("p_name").alias("len"), F.translate("p_name", "aei", "xyz").alias("tr"), F.levenshtein("p_name", "p_type").alias("lev")), "SELECT p_partkey, upper(p_name) AS up, substr(p_name, 2, 4) AS sub, length(p_name)::INTEGER AS len, translate(p_name, 'aei', 'xyz') AS tr, levenshtein(p_name, p_type)::INTEGER AS lev FROM part")
q("dates", lambda s, d: T(s, d, "orders").select("o_orderkey", F.date_trunc("month", "o_orderdate").alias("month"), F.datediff(F.lit("1998-12-31").cast("date"), F.col("o_orderdate").cast("date")).alias("age"), F.unix_timestamp("o_orderdate").alias("sec"), (F.col("o_orderdate") + F.expr("make_interval(0, 1, 0, 2)")).alias("due")), "SELECT o_orderkey, date_trunc('month', o_orderdate)::TIMESTAMP AS month, date_diff('day', o_orderdate::DATE, DATE '1998-12-31')::INTEGER AS age, epoch(o_orderdate)::BIGINT AS sec, o_orderdate + INTERVAL 1 MONTH + INTERVAL 2 DAY AS due FROM orders")
q("maths", lambda s, d: T(s, d, "part").select("p_partkey", F.round(F.log("p_retailprice"), 6).alias("ln"), F.round(F.sqrt("p_retailprice"), 6).alias("root"), F.ceil("p_retailprice").alias("up"), F.pmod("p_size", F.lit(7)).alias("m"), F.greatest("p_size", F.lit(20)).alias("big")), "SELECT p_partkey, round(ln(p_retailprice), 6) AS ln, round(sqrt(p_retailprice), 6) AS root, ceil(p_retailprice)::BIGINT AS up, p_size % 7 AS m, greatest(p_size, 20) AS big FROM part")
q("arrays", lambda s, d: T(s, d, "embeddings").select("vec_id", F.round(F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x * x), 6).alias("sq"), F.size(F.filter("embedding", lambda x: x > 0)).alias("pos"), F.round(F.element_at(F.sort_array(F.transform("embedding", lambda x: x.cast("double"))), 1), 6).alias("low"), F.size(F.array_distinct(F.slice("embedding", 1, 5))).alias("five")), "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 6) AS sq, len(list_filter(embedding, lambda x: x > 0))::INTEGER AS pos, round(list_min(embedding)::DOUBLE, 6) AS low, len(list_distinct(embedding[1:5]))::INTEGER AS five FROM embeddings")
q("maps_structs", lambda s, d: T(s, d, "events").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n")).groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m")).select("user_id", F.coalesce(F.try_element_at("m", F.lit("click")), F.lit(0)).alias("clicks"), F.size("m").alias("kinds")), "SELECT user_id, count(*) FILTER (WHERE event_type = 'click') AS clicks, count(DISTINCT event_type)::INTEGER AS kinds FROM events GROUP BY 1")
q("json", lambda s, d: T(s, d, "events").select("event_id", F.from_json("props", EVENT_PROPS)["k"].alias("k"), F.get_json_object("props", "$.k").alias("raw"), F.to_json(F.struct("user_id")).alias("out")), """SELECT event_id, json_extract_string(props, '$.k')::BIGINT AS k, json_extract_string(props, '$.k') AS raw, '{"user_id":' || user_id || '}' AS out FROM events""")
q("hash_sample", lambda s, d: T(s, d, "documents").where(F.conv(F.substring(F.md5(F.col("doc_id").cast("string")), 1, 4), 16, 10).cast("int") % 2 == 0).select("doc_id"), "SELECT doc_id FROM documents WHERE ('0x' || substr(md5(doc_id::VARCHAR), 1, 4))::INTEGER % 2 = 0")
q("sample", lambda s, d: _share(T(s, d, "lineitem").sample(0.1, 7), T(s, d, "lineitem"), 0.1), "SELECT true AS near")
q("sample_by", lambda s, d: T(s, d, "lineitem").sampleBy("l_returnflag", {"A": 1.0, "R": 0.0}, 7).groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n")), "SELECT l_returnflag, count(*) AS n FROM lineitem WHERE l_returnflag = 'A' GROUP BY 1")


def _share(drawn, whole, p):
    """Whether a sample's size lies within five standard errors of its share."""
    n = whole.agg(F.count(F.lit(1)).alias("n"))
    return drawn.agg(F.count(F.lit(1)).alias("m")).crossJoin(n).select((F.abs(F.col("m") - p * F.col("n")) <= 5 * F.sqrt(p * (1 - p) * F.col("n")) + 1).alias("near"))


def subqueries(s, d):
    for t in ("orders", "customer"):
        T(s, d, t).createOrReplaceTempView(f"pc_sub_{t}")
    return s.sql("SELECT c_custkey FROM pc_sub_customer c WHERE c_acctbal > (SELECT avg(c_acctbal) FROM pc_sub_customer) AND EXISTS (SELECT 1 FROM pc_sub_orders WHERE o_custkey = c_custkey) AND c_nationkey IN (SELECT c_nationkey FROM pc_sub_customer WHERE c_mktsegment = 'BUILDING')")


q("subqueries", subqueries, "SELECT c_custkey FROM customer c WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer) AND EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey) AND c_nationkey IN (SELECT c_nationkey FROM customer WHERE c_mktsegment = 'BUILDING')")
q("statistics", lambda s, d: T(s, d, "lineitem").agg(F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("corr"), F.round(F.percentile("l_quantity", 0.5), 6).alias("p50"), F.median("l_discount").alias("med"), F.round(F.stddev("l_tax"), 6).alias("sd")), "SELECT round(corr(l_quantity, l_extendedprice), 6) AS corr, round(quantile_cont(l_quantity, 0.5), 6) AS p50, median(l_discount) AS med, round(stddev(l_tax), 6) AS sd FROM lineitem")
