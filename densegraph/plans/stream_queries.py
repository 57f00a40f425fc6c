"""Stream queries; the SQL of each is the same question over the whole table."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators.discover import block_edges
from ..registry import register
from ..sources.graphs import graph_sql, modular, table
from ..streaming import edges as s


def naive(c: str):
    """A time without zone, as the tables hold it."""
    return F.col(c).cast("timestamp_ntz").alias(c)


@register("r90_ingest", "SELECT event_id, user_id AS src, CAST(json_extract_string(props, '$.k') AS BIGINT) + 1000000000 AS dst FROM events")
def ingest(spark, sf):
    return s.drained(s.edge_stream(spark, sf).select("event_id", "src", "dst"))


@register("r91_tumbling", "SELECT date_trunc('day', ts) AS start, count(*) AS n FROM events GROUP BY 1")
def tumbling(spark, sf):
    return s.drained(s.window_counts(s.edge_stream(spark, sf), "1 day"), "complete").select(naive("start"), "n")


@register("r91_sliding", "SELECT start, count(*) AS n FROM (SELECT time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '1970-01-01') - INTERVAL 6 HOUR * k AS start FROM events, (SELECT unnest([0, 1, 2, 3]) AS k) x) w GROUP BY start")
def sliding(spark, sf):
    return s.drained(s.window_counts(s.edge_stream(spark, sf), "1 day", "6 hours"), "complete").select(naive("start"), "n")


@register("r92_sessions", "WITH e AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 2 HOUR THEN 0 ELSE 1 END AS new FROM events), g AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM e) SELECT user_id, min(ts) AS start, count(*) AS n FROM g GROUP BY user_id, k")
def session_runs(spark, sf):
    return s.drained(s.sessions(s.events(spark, sf), "2 hours"), "complete").select("user_id", naive("start"), "n")


@register("r93_watermark", "SELECT start, n FROM (SELECT date_trunc('day', ts) AS start, count(*) AS n FROM events GROUP BY 1) d WHERE start + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events)")
def watermark(spark, sf):
    """Append mode gives the windows that the watermark has closed."""
    late = s.edge_stream(spark, sf).withWatermark("ts", "1 hour")
    return s.drained(s.window_counts(late, "1 day")).select(naive("start"), "n")


@register("r94_fingerprints", f"SELECT src, min({modular('dst', 42, 0)}) AS h0, min({modular('dst', 42, 1)}) AS h1 FROM ({graph_sql('user_key')}) g GROUP BY src")
def fingerprints(spark, sf):
    return s.drained(s.streamed_fingerprints(s.edge_stream(spark, sf)), "complete")


@register("r95_distinct_edges", graph_sql("user_key"))
def distinct(spark, sf):
    return s.drained(s.edge_stream(spark, sf).select("src", "dst").dropDuplicates(["src", "dst"]))


@register("r96_adjacency_state", f"SELECT src, count(*) AS targets FROM ({graph_sql('user_key')}) g GROUP BY src")
def state(spark, sf):
    out = s.drained(s.adjacency_state(s.edge_stream(spark, sf).select("src", "dst")), "update")
    return out.groupBy("src").agg(F.max("targets").alias("targets"))


@register("r97_stream_static", "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY c_mktsegment")
def static_join(spark, sf):
    c = table(spark, sf, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    return s.drained(s.events(spark, sf).join(c, "user_id").groupBy("c_mktsegment").agg(F.count("*").alias("n")), "complete")


@register("r97_stream_stream", "SELECT v.event_id AS view_id, p.event_id AS purchase_id FROM events v JOIN events p ON v.user_id = p.user_id AND p.ts >= v.ts AND p.ts <= v.ts + INTERVAL 1 HOUR WHERE v.event_type = 'view' AND p.event_type = 'purchase'")
def stream_join(spark, sf):
    v = s.events(spark, sf).where("event_type = 'view'").select(F.col("event_id").alias("view_id"), "user_id", F.col("ts").alias("tv")).withWatermark("tv", "1 day")
    p = s.events(spark, sf).where("event_type = 'purchase'").select(F.col("event_id").alias("purchase_id"), F.col("user_id").alias("buyer"), F.col("ts").alias("tp")).withWatermark("tp", "1 day")
    both = v.join(p, F.expr("user_id = buyer AND tp >= tv AND tp <= tv + INTERVAL 1 HOUR"))
    return s.drained(both.select("view_id", "purchase_id"))


@register("r98_micro_batch_mining", graph_sql("user_key"))
def mining(spark, sf):
    blocks, rest = s.mine_batches(spark, sf)
    return block_edges(blocks).select("src", "dst").union(rest)
