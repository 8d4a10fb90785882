"""Streams over events, each beside its batch twin; user-defined functions beside SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import udfs
from ..operators.products import map_rows
from ..plans.costs import order_cost
from ..sources.tables import table
from ..streaming import edges
from . import query
from .common import generated, inputs

HOUR = 3_600_000_000


def _stream(spark, sf_dir, **options):
    return edges.watermarked(edges.event_stream(spark, edges.staged(spark, sf_dir, **options)))


@query(f"SELECT (epoch_us(ts) // {HOUR} * {HOUR})::BIGINT AS start_us, event_type, count(*) AS n, sum(user_id)::BIGINT AS users FROM events GROUP BY 1, 2")
def stream_tumbling(spark, sf_dir):
    """Complete output, so that the last windows are there too."""
    out = edges.finish(edges.tumbling(_stream(spark, sf_dir)), mode="complete")
    return out.select(F.unix_micros("start").alias("start_us"), "event_type", "n", "users")


@query(f"SELECT ((epoch_us(ts) // {HOUR // 4} - k) * {HOUR // 4})::BIGINT AS start_us, event_type, count(*) AS n, sum(user_id)::BIGINT AS users FROM events, range(4) r(k) GROUP BY 1, 2")
def stream_sliding(spark, sf_dir):
    out = edges.finish(edges.tumbling(_stream(spark, sf_dir), "1 hour", "15 minutes"), mode="complete")
    return out.select(F.unix_micros("start").alias("start_us"), "event_type", "n", "users")


@query(
    """WITH g AS (SELECT user_id, epoch_us(ts) AS us, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) < 1800000000 THEN 0 ELSE 1 END AS fresh FROM events),
s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY us ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT min(us) AS start_us, user_id, count(*) AS n FROM s GROUP BY user_id, k"""
)
def stream_session(spark, sf_dir):
    out = edges.finish(edges.sessions(_stream(spark, sf_dir)), mode="complete")
    return out.select(F.unix_micros("start").alias("start_us"), "user_id", "n")


@query("SELECT count(*) AS n FROM (SELECT DISTINCT event_id FROM events)")
def stream_dedup(spark, sf_dir):
    stream = _stream(spark, sf_dir)
    return edges.finish(stream.dropDuplicatesWithinWatermark(["event_id"]).select("event_id")).agg(F.count(F.lit(1)).alias("n"))


@query("SELECT user_id, count(*) AS degree FROM events GROUP BY user_id")
def stream_running_degree(spark, sf_dir):
    out = edges.finish(edges.running_degree(_stream(spark, sf_dir)), mode="update")
    return out.groupBy("user_id").agg(F.max("degree").alias("degree"))


PIECES = """SELECT *, least(((epoch_us(ts) - low) * 3 // (high - low + 1)), 2) AS piece FROM events, (SELECT min(epoch_us(ts)) AS low, max(epoch_us(ts)) AS high FROM events)"""


@query(
    f"""WITH p AS (SELECT *, epoch_us(ts) // {HOUR} * {HOUR} + {HOUR} AS closes FROM ({PIECES})), w AS (SELECT max(epoch_us(ts)) - 600000000 AS mark FROM p WHERE piece = 0)
SELECT count(*) FILTER (closes <= high - 600000000) + count(*) FILTER (piece = 0 AND event_id % 10 = 0 AND closes > mark) AS counted FROM p, w"""
)
def stream_late_dropped(spark, sf_dir):
    """Rows counted in closed windows, with rows of the first piece that come again in the third.

    A batch drops what was late already when the batch before it began, so only windows that were open after the first piece take late rows.
    """
    out = edges.finish(edges.tumbling(_stream(spark, sf_dir, late=True)))
    return out.agg(F.sum("n").alias("counted"))


@query(
    """SELECT a.event_id AS left_id, b.event_id AS right_id FROM events a JOIN events b ON a.user_id = b.user_id
WHERE a.event_type = 'view' AND b.event_type = 'purchase' AND epoch_us(b.ts) BETWEEN epoch_us(a.ts) AND epoch_us(a.ts) + 600000000"""
)
def stream_stream_join(spark, sf_dir):
    """Purchases at most ten minutes after a view of the same user, from two streams."""
    folder = edges.staged(spark, sf_dir)
    of = lambda kind: edges.event_stream(spark, folder).where(F.col("event_type") == kind)
    return edges.finish(edges.interval_join(of("view"), of("purchase")))


@query(
    f"""WITH p AS ({PIECES}), e AS (SELECT user_id, event_type, min(piece) AS born FROM p GROUP BY 1, 2), b AS (SELECT k::INT AS batch FROM range(3) r(k)),
u AS (SELECT batch, user_id, count(*) AS degree, max(born) AS latest FROM b JOIN e ON born <= batch GROUP BY 1, 2)
SELECT batch, sum(degree)::BIGINT AS edges, count(*) FILTER (latest = batch) AS touched, coalesce(sum(degree) FILTER (latest = batch), 0)::DOUBLE AS total FROM u GROUP BY batch"""
)
def stream_edge_refresh(spark, sf_dir):
    """The graph after each batch, and inference at the users that it touches."""
    return edges.refresh(edges.event_stream(spark, edges.staged(spark, sf_dir)))


@query(f"SELECT vid, fid, round(exp(val) / sum(exp(val)) OVER (PARTITION BY vid), 9) AS val FROM ({generated(4)})")
def udf_pandas_scalar(spark, sf_dir):
    out = inputs(spark, sf_dir, 4).select("vid", F.posexplode(udfs.softmax("h")).alias("fid", "val"))
    return out.withColumn("val", F.round("val", 9))


@query(f"SELECT vid % 7 AS k, fid, sum(val) + 0.0 AS val FROM ({generated(4)}) GROUP BY 1, 2")
def udf_pandas_agg(spark, sf_dir):
    out = inputs(spark, sf_dir, 4).groupBy((F.col("vid") % 7).alias("k")).agg(udfs.vec_sum("h").alias("h"))
    return out.select("k", F.posexplode("h").alias("fid", "val"))


@query(f"SELECT vid, fid, 2 * val AS val FROM ({generated(4)})")
def udf_arrow_map(spark, sf_dir):
    return map_rows(inputs(spark, sf_dir, 4), lambda h: 2 * h, "h", "h").select("vid", F.posexplode("h").alias("fid", "val"))


@query("SELECT event_type, count(*) AS n_left, (SELECT count(*) FROM events b WHERE b.event_type = a.event_type AND b.value > 50) AS n_right FROM events a GROUP BY event_type")
def udf_cogroup(spark, sf_dir):
    import pandas as pd

    e = table(spark, sf_dir, "events").select("event_type", "event_id", "value")
    join = lambda key, a, b: pd.DataFrame({"event_type": [key[0]], "n_left": [len(a)], "n_right": [len(b)]})
    return e.groupBy("event_type").cogroup(e.where("value > 50").groupBy("event_type")).applyInPandas(join, "event_type string, n_left long, n_right long")


@query("SELECT item_id, (p - 1)::INT AS position, substr(text, p, 4) AS gram FROM benchmark, LATERAL (SELECT unnest(range(1, length(text) - 2)) AS p)")
def udtf_ngrams(spark, sf_dir):
    udfs.register(spark)
    table(spark, sf_dir, "benchmark").createOrReplaceTempView("relayout_texts")
    return spark.sql("SELECT item_id, position, gram FROM relayout_texts, LATERAL ngrams(text, 4)")


@query(f"SELECT * FROM (VALUES {', '.join(f'({c.comm}::BIGINT, {c.sparse}::BIGINT)' for c in [order_cost('DSDS', (8, 4, 3))])}) t(comm, sparse)")
def udtf_order_steps(spark, sf_dir):
    udfs.register(spark)
    return spark.sql("SELECT sum(width) FILTER (WHERE kind = 'relayout') AS comm, sum(width) FILTER (WHERE kind = 'sparse') AS sparse FROM order_steps('DSDS', 8, 4, 3)")
