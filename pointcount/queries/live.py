"""Streams drained over ``events``, with batch twins in SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators.additive import build_additive
from ..sources.io import event_stream, read_table, shared_scratch
from ..spec import SketchSpec
from ..streaming import live as L
from . import text
from .streams import part_stream  # noqa: F401  (the static side of other queries)

CATALOG: dict = {}
SPEC = SketchSpec("row_signed", 64)
FOREVER = "36500 days"  # of lateness: nothing is dropped, so the batch twin holds


def items(s, d):
    return L.item_stream(event_stream(s, d))


CATALOG["live_additive"] = (
    lambda s, d: L.drained(L.additive_state(items(s, d), SPEC), "complete").where("val <> 0"),
    f"WITH {text.EVENT}, {text.grid(SPEC)} SELECT row::INTEGER AS row, col, val FROM grid WHERE val <> 0",
)
DAYS = "days AS (SELECT CAST(user_id AS VARCHAR) || ':' || event_type AS item, 1::BIGINT AS c, epoch(time_bucket(INTERVAL 1 DAY, ts, TIMESTAMP '1970-01-01'))::BIGINT AS day FROM events), stream AS (SELECT * FROM days)"
CATALOG["live_tumbling"] = (
    lambda s, d: L.drained(L.windowed_sketch(items(s, d), SPEC, FOREVER, "1 day"), "complete").select(F.unix_timestamp("window.start").alias("day"), "row", "col", "val"),
    f"WITH {DAYS}, {text.grid(SPEC, 'day, ')} SELECT day, row::INTEGER AS row, col, val FROM grid",
)
SLIDES = "stream AS (SELECT CAST(user_id AS VARCHAR) || ':' || event_type AS item, 1::BIGINT AS c, epoch(time_bucket(INTERVAL 6 HOURS, ts, TIMESTAMP '1970-01-01'))::BIGINT - 21600 * k AS start FROM events, (SELECT unnest(range(4)) AS k))"
CATALOG["live_sliding"] = (
    lambda s, d: L.drained(L.windowed_sketch(items(s, d), SPEC, FOREVER, "1 day", "6 hours"), "complete").select(F.unix_timestamp("window.start").alias("start"), "row", "col", "val"),
    f"WITH {SLIDES}, {text.grid(SPEC, 'start, ')} SELECT start, row::INTEGER AS row, col, val FROM grid",
)
CATALOG["live_sessions"] = (
    lambda s, d: L.drained(L.sessions(event_stream(s, d), FOREVER, "30 minutes"), "complete").select("user_id", F.unix_micros("session.start").alias("start"), "n"),
    "WITH g AS (SELECT user_id, ts, CASE WHEN lag(ts) OVER w IS NULL OR epoch_us(ts) - epoch_us(lag(ts) OVER w) >= 1800000000 THEN 1 ELSE 0 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), n AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts RANGE UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, epoch_us(min(ts)) AS start, count(*) AS n FROM n GROUP BY user_id, k",
)
ORDERED = {"row_min": "row_min_cu", "flat_min": "flat_min_cu", "row_signed": "row_signed_cu", "decay_linear": "decay_linear_cu", "decay_sqrt": "decay_sqrt_cu"}


def conservative(s, d, spec):
    """Four files of events, so four triggers: each goes on from the state of the one before."""
    return L.drained(L.conservative_state(items(s, d), spec), "update", ["shard", "row", "col"]).where("val <> 0").select("row", "col", "val")


for name, method in ORDERED.items():
    spec = SketchSpec(method, 64)
    CATALOG[f"live_conservative{'' if name == 'row_min' else '_' + name}"] = (lambda s, d, spec=spec: conservative(s, d, spec), f"WITH {text.EVENT}, {text.folded(spec, 'stream', 'event_id')} SELECT row::INTEGER AS row, col, val FROM grid")
#: Rows of a file are late if their day ended before the watermark in force, which lags two files; days that the last
#: watermark has passed are given out.
LATE = """parts AS (SELECT *, floor((event_id - (SELECT min(event_id) FROM events)) * 4 / (SELECT max(event_id) - min(event_id) + 1 FROM events)) AS k, time_bucket(INTERVAL 1 DAY, ts, TIMESTAMP '1970-01-01') AS start FROM events),
tops AS (SELECT k, max(max(ts)) OVER (ORDER BY k ROWS BETWEEN UNBOUNDED PRECEDING AND 2 PRECEDING) - INTERVAL 1 HOUR AS mark FROM parts GROUP BY k),
stream AS (SELECT CAST(user_id AS VARCHAR) || ':' || event_type AS item, 1::BIGINT AS c, epoch(start)::BIGINT AS day FROM parts JOIN tops USING (k) WHERE (mark IS NULL OR start + INTERVAL 1 DAY > mark) AND start + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events))"""
CATALOG["live_late_data"] = (
    lambda s, d: L.drained(L.windowed_sketch(items(s, d), SPEC, "1 hour", "1 day"), "append").select(F.unix_timestamp("window.start").alias("day"), "row", "col", "val"),
    f"WITH {LATE}, {text.grid(SPEC, 'day, ')} SELECT day, row::INTEGER AS row, col, val FROM grid",
)
CATALOG["live_dedupe"] = (
    lambda s, d: L.drained(L.deduplicated(event_stream(s, d), FOREVER), "append").groupBy("event_type").agg(F.count(F.lit(1)).alias("n")),
    "SELECT event_type, count(DISTINCT event_id) AS n FROM events GROUP BY 1",
)
MIN = SketchSpec("row_min", 64)


def probed(s, d):
    stored = build_additive(L.item_stream(read_table(s, d, "events")), MIN)
    return L.drained(L.probed(items(s, d), stored), "append").groupBy("item").agg(F.max("est").alias("est"))


CATALOG["live_static_query"] = (probed, f"WITH {text.EVENT}, {text.grid(MIN)}, {text.estimates(MIN)} SELECT item, est::BIGINT AS est FROM est")


def joined(s, d):
    e = event_stream(s, d)
    return L.drained(L.interval_join(e.where("event_type = 'click'"), event_stream(s, d).where("event_type = 'purchase'"), FOREVER, 86_400), "append")


CATALOG["live_interval_join"] = (joined, "SELECT a.event_id AS left_id, b.event_id AS right_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 86400 SECONDS")
MONTHS = "stream AS (SELECT CAST(user_id AS VARCHAR) || ':' || event_type AS item, 1::BIGINT AS c, strftime(ts, '%Y-%m') AS month FROM events)"
CATALOG["live_rollup"] = (
    lambda s, d: L.drained(L.windowed_sketch(items(s, d), SPEC, FOREVER, "1 day"), "complete").groupBy(F.date_format("window.start", "yyyy-MM").alias("month"), "row", "col").agg(F.sum("val").alias("val")),
    f"WITH {MONTHS}, {text.grid(SPEC, 'month, ')} SELECT month, row::INTEGER AS row, col, val FROM grid",
)


def once(s, d):
    path = shared_scratch(s, "live")
    run = items(s, d).writeStream.foreachBatch(L.once_into(f"{path}/out")).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start()
    run.awaitTermination()
    return s.read.parquet(f"{path}/out").groupBy("item").agg(F.sum("c").alias("n"))


CATALOG["live_exactly_once"] = (once, f"WITH {text.EVENT} SELECT item, sum(c)::BIGINT AS n FROM stream GROUP BY item")
