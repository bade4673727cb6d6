"""Streams: pairs answered against static labels, windows over events, and growing chains. Each is run to its end for a result."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chainrelay.query.answer import reach_scan
from chainrelay.session import shared_dir, table

EVENT = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """events as a stream; ts is cast, as a watermark needs a timestamp with zone."""
    return spark.readStream.schema(EVENT).option("pathGlobFilter", "*.parquet").parquet(f"{sf_dir}/events.parquet*").withColumn("ts", F.col("ts").cast("timestamp"))


def to_end(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream over what there is and gives what it wrote."""
    spark = stream.sparkSession
    root = f"{shared_dir(spark).rstrip('/')}/stream-{uuid.uuid4().hex}"
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", f"{root}/out").option("checkpointLocation", f"{root}/state").outputMode(mode).trigger(availableNow=True).start()
    else:
        q = stream.writeStream.foreachBatch(lambda df, i: df.write.mode("overwrite").parquet(f"{root}/out")).option("checkpointLocation", f"{root}/state").outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{root}/out")


def tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    counts = read_events(spark, sf_dir).groupBy(F.window("ts", "1 day"), "event_type").agg(F.count("*").alias("n"))
    return to_end(counts, "complete").select(F.col("window.start").cast("timestamp_ntz").alias("day"), "event_type", "n")


def sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    counts = read_events(spark, sf_dir).groupBy(F.window("ts", "1 day", "6 hours")).agg(F.count("*").alias("n"))
    return to_end(counts, "complete").select(F.col("window.start").cast("timestamp_ntz").alias("start"), "n")


def sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = read_events(spark, sf_dir).groupBy(F.session_window("ts", "30 minutes"), "user_id").agg(F.count("*").alias("n"))
    return to_end(found, "complete").select("user_id", F.col("session_window.start").cast("timestamp_ntz").alias("start"), "n")


def deduplicated(spark: SparkSession, sf_dir: str) -> DataFrame:
    return to_end(read_events(spark, sf_dir).withWatermark("ts", "36500 days").dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "user_id"))


def interval_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each purchase with the same user's views in the hour before it."""
    e = read_events(spark, sf_dir).select("event_id", "ts", "user_id", "event_type")
    view = e.where("event_type = 'view'").select(F.col("event_id").alias("view_id"), F.col("user_id").alias("vu"), F.col("ts").alias("vt")).withWatermark("vt", "36500 days")
    buy = e.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase_id"), "user_id", "ts").withWatermark("ts", "36500 days")
    return to_end(buy.join(view, F.expr("vu = user_id AND vt <= ts AND vt >= ts - INTERVAL 1 HOUR")).select("purchase_id", "view_id"))


def chain_append(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The next position on each user's chain, kept as state: (vid, cid, oid) in the order of arrival within a batch by time."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def grow(key, parts, state: GroupState):
        at = state.get[0] if state.exists else 0
        rows = pd.concat(list(parts)).sort_values(["ts", "event_id"])
        state.update((at + len(rows),))
        yield pd.DataFrame({"vid": rows["event_id"].to_numpy(), "cid": key[0], "oid": range(at + 1, at + len(rows) + 1)})

    e = read_events(spark, sf_dir).select("event_id", "ts", "user_id")
    return to_end(e.groupBy("user_id").applyInPandasWithState(grow, "vid long, cid long, oid int", "at long", "append", GroupStateTimeout.NoTimeout))


def stream_reach(queries: DataFrame, index, path: str) -> DataFrame:
    """A stream of pairs answered batch by batch against static labels."""
    spark = queries.sparkSession
    root = f"{path.rstrip('/')}/pairs-{uuid.uuid4().hex}"
    queries.write.parquet(f"{root}/in")
    pairs = spark.readStream.schema("qid long, u long, v long").parquet(f"{root}/in")
    q = pairs.writeStream.foreachBatch(lambda df, i: reach_scan(df, index).write.mode("append").parquet(f"{root}/out")).option("checkpointLocation", f"{root}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.parquet(f"{root}/out")


def grow_contour(contour: DataFrame, chain: DataFrame, new_chain: DataFrame, new_edges: DataFrame) -> DataFrame:
    """The contour after vertices arrive that only get edges from the past: what reaches a new vertex is what reaches its predecessors.

    new_chain places the arrivals at the ends of their chains; new_edges (src, dst) lead to arrivals only.
    """
    from chainrelay.contour.build import contour_squaring

    # old cells stay cells: an arrival is later than all on its chain, so it can't bring an earlier entry
    base = contour.select(F.col("p_vid").alias("src"), F.col("q_vid").alias("dst"))
    return contour_squaring(base.union(new_edges.select("src", "dst")), chain.union(new_chain))


def registered() -> dict[str, Callable]:
    return {"stream_tumbling": tumbling, "stream_sliding": sliding, "stream_session": sessions, "stream_dedup": deduplicated, "stream_interval_join": interval_join, "stream_chain_append": chain_append}


SQL = {
    "stream_tumbling": "SELECT date_trunc('day', ts) AS day, event_type, count(*) AS n FROM events GROUP BY ALL",
    "stream_sliding": "SELECT start, count(*) AS n FROM (SELECT time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '1970-01-01') - to_hours(6 * k) AS start FROM events, (SELECT unnest(range(0, 4)) AS k)) GROUP BY start",
    "stream_session": "SELECT user_id, min(ts) AS start, count(*) AS n FROM (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS g FROM (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, g",
    "stream_dedup": "SELECT DISTINCT event_id, user_id FROM events",
    "stream_interval_join": "SELECT b.event_id AS purchase_id, a.event_id AS view_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND a.ts <= b.ts AND a.ts >= b.ts - INTERVAL 1 HOUR",
    "stream_chain_append": "SELECT event_id AS vid, user_id AS cid, CAST(row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS INTEGER) AS oid FROM events",
}
