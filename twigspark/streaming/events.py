"""Structured Streaming around the store (S1-S7): arriving roots, edges and events; every query has a batch twin."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from twigspark.match.matching import match_growth
from twigspark.model.graph import PropertyGraph
from twigspark.model.pattern import TreePattern
from twigspark.plans.keep import fresh_path
from twigspark.sources.tables import scan
from twigspark.store.streams import following_edges

SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def read_event_stream(spark: SparkSession, folder: str, name: str = "events.parquet", schema: str = SCHEMA) -> DataFrame:
    """Events as a file stream with an explicit schema; event time is cast to UTC timestamps, which watermarks need."""
    stream = spark.readStream.schema(schema).option("pathGlobFilter", name).parquet(folder)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def run_available_now(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a streaming query over what is there, into Parquet (append) or the state of the last batch (complete), and read it back."""
    spark = stream.sparkSession
    at = fresh_path(spark, "stream")
    writer = stream.writeStream.trigger(availableNow=True).option("checkpointLocation", f"{at}/checkpoint")
    if mode == "append":
        writer = writer.outputMode("append").format("parquet").option("path", f"{at}/out")
    else:
        writer = writer.outputMode(mode).foreachBatch(lambda df, n: df.write.mode("overwrite").parquet(f"{at}/out"))
    writer.start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{at}/out")


def windowed_degree(stream: DataFrame, size: str, slide: str | None = None, watermark: str = "1 day") -> DataFrame:
    """Events by type in tumbling or sliding windows."""
    window = F.window("ts", size, slide) if slide else F.window("ts", size)
    return stream.withWatermark("ts", watermark).groupBy(window, "event_type").agg(F.count("*").alias("n"))


def sessions(stream: DataFrame, gap: str = "6 hours", watermark: str = "1 day") -> DataFrame:
    """Sessions of a user (S3)."""
    return stream.withWatermark("ts", watermark).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))


def match_stream(roots: DataFrame, graph: PropertyGraph, pattern: TreePattern) -> DataFrame:
    """Matches of arriving root candidates (``n0``) against the static store, by stream-static joins."""
    ok = graph.passing(pattern.nodes[0])
    roots = roots if ok is None else roots.join(ok.withColumnRenamed("nid", "n0"), "n0", "left_semi")
    return match_growth(graph, pattern, roots=roots, layout=None, output="bindings")


STORED = "elabel string, src long, ordinal int, dst long, batch long"


def ingest_batch(spark: SparkSession, path: str, batch: DataFrame, number: int) -> None:
    """One batch of arriving edges (``elabel, src, dst``), as a folder of its own: ordinals follow those of all other batches, so a
    batch that is repeated after a failure replaces its own part with the same rows."""
    others = spark.read.schema(STORED).parquet(path).where(F.col("batch") != number).drop("batch")
    following_edges(others, batch).write.mode("overwrite").parquet(f"{path}/batch={number}")


def ingest_edges(stream: DataFrame, path: str) -> None:
    """Append arriving edges to stored streams; new ordinals follow the stored ones."""
    spark = stream.sparkSession
    spark.createDataFrame([], STORED).drop("batch").write.mode("overwrite").parquet(f"{path}/batch=-1")
    stream.writeStream.trigger(availableNow=True).option("checkpointLocation", f"{path}-checkpoint").foreachBatch(lambda df, n: ingest_batch(spark, path, df, n)).start().awaitTermination()


def number_edges(stream: DataFrame) -> DataFrame:
    """Arriving edges (``elabel, src, dst``) with ordinals from keyed state: one count for each label and source, no look at the
    stored streams (S4, the other way). Old ordinals never change; edges of a source in one batch are numbered as they come, in
    bounded frames, so a hot source is never held as a whole. Edges without a label or source form groups of their own. The
    state store is the session's; for many sources that is the RocksDB provider."""

    def number(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        following = state.get[0] if state.exists else 0
        for frame in frames:
            yield frame[["elabel", "src", "dst"]].assign(ordinal=range(following, following + len(frame)))[["elabel", "src", "ordinal", "dst"]]
            following += len(frame)
        state.update((following,))

    edges = stream.select("elabel", "src", "dst")
    return edges.groupBy("elabel", "src").applyInPandasWithState(number, "elabel string, src long, ordinal int, dst long", "following long", "append", GroupStateTimeout.NoTimeout)


def click_then_purchase(stream: DataFrame, within: str = "1 hour") -> DataFrame:
    """A purchase within some time of a click of the same user: stream-stream interval join."""
    clicks = stream.where("event_type = 'click'").withWatermark("ts", "2 hours").select(F.col("user_id"), F.col("event_id").alias("click_id"), F.col("ts").alias("clicked"))
    buys = stream.where("event_type = 'purchase'").withWatermark("ts", "2 hours").select(F.col("user_id").alias("buyer"), F.col("event_id").alias("purchase_id"), F.col("ts").alias("bought"))
    return clicks.join(buys, F.expr(f"user_id = buyer AND bought >= clicked AND bought <= clicked + INTERVAL {within}")).select("user_id", "click_id", "purchase_id")


def dedup_late(stream: DataFrame, delay: str = "1 day") -> DataFrame:
    """One event for each id within the watermark."""
    return stream.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def event_edges(spark: SparkSession, folder: str) -> DataFrame:
    """The events as a stream of edges from users."""
    return read_event_stream(spark, folder).select(F.col("event_type").alias("elabel"), (F.col("user_id") * 32 + 2).alias("src"), (F.col("event_id") * 32 + 7).alias("dst"))


def ingested(spark: SparkSession, folder: str) -> DataFrame:
    """The event edges after streaming ingest, in the form of label streams."""
    at = fresh_path(spark, "ingest")
    ingest_edges(event_edges(spark, folder), at)
    return spark.read.schema(STORED).parquet(at).drop("batch")


def repeated_events(spark: SparkSession, folder: str) -> DataFrame:
    """The events as a stream in which every event comes twice, the second time in a later file."""
    at = fresh_path(spark, "twice")
    events = scan(spark, folder, "events")
    events.write.parquet(f"{at}/first")
    events.coalesce(1).write.parquet(f"{at}/second")
    stream = spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", 1000).parquet(f"{at}/*")
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def queries():
    from twigspark.plans.workloads import PATTERNS
    from twigspark.sources.tables import from_tables

    day = lambda c: F.date_format(c, "yyyy-MM-dd")
    q = {}
    q["stream_daily_degree"] = lambda s, d: run_available_now(windowed_degree(read_event_stream(s, d), "1 day"), "complete").select(day("window.start").alias("day"), "event_type", "n")
    q["stream_weekly_sliding"] = lambda s, d: run_available_now(windowed_degree(read_event_stream(s, d), "7 days", "1 day"), "complete").select(day("window.start").alias("day"), "event_type", "n")
    q["stream_sessions"] = lambda s, d: run_available_now(sessions(read_event_stream(s, d)), "complete").groupBy("user_id").agg(F.count("*").alias("sessions"), F.max("n").alias("longest"))
    q["stream_match_roots"] = lambda s, d: run_available_now(match_stream(read_event_stream(s, d).where("event_type = 'signup'").select((F.col("user_id") * 32 + 2).alias("n0")), from_tables(s, d), PATTERNS["p4"]))
    q["stream_ingest_edges"] = ingested
    fans = lambda e: e.groupBy("elabel", "src").agg(F.count("*").alias("edges"), F.countDistinct("ordinal").alias("ordinals"), F.max("ordinal").alias("last"), F.min("dst").alias("least_dst"), F.sum("dst").alias("dst_sum"))
    q["stream_number_edges"] = lambda s, d: fans(run_available_now(number_edges(event_edges(s, d))))
    q["stream_click_purchase"] = lambda s, d: run_available_now(click_then_purchase(read_event_stream(s, d)))
    q["stream_dedup"] = lambda s, d: run_available_now(dedup_late(repeated_events(s, d))).select("event_id", "event_type")
    q["batch_daily_degree"] = lambda s, d: scan(s, d, "events").groupBy(F.date_format("ts", "yyyy-MM-dd").alias("day"), "event_type").agg(F.count("*").alias("n"))
    return q


def oracle_sql():
    from twigspark.plans import oracle
    from twigspark.plans.workloads import PATTERNS

    o = {}
    o["stream_daily_degree"] = o["batch_daily_degree"] = "SELECT strftime(ts, '%Y-%m-%d') AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2"
    o["stream_weekly_sliding"] = "SELECT strftime(date_trunc('day', ts) - to_days(k::INTEGER), '%Y-%m-%d') AS day, event_type, count(*) AS n FROM events, range(7) r(k) GROUP BY 1, 2"
    o["stream_sessions"] = "WITH a AS (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOUR THEN 1 ELSE 0 END AS c FROM events), b AS (SELECT user_id, sum(c) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM a), c AS (SELECT user_id, k, count(*) AS n FROM b GROUP BY 1, 2) SELECT user_id, count(*) AS sessions, max(n) AS longest FROM c GROUP BY 1"
    o["stream_match_roots"] = oracle.wrapped(PATTERNS["p4"], "SELECT m.* FROM m JOIN events e ON e.event_type = 'signup' AND e.user_id * 32 + 2 = m.n0")
    o["stream_ingest_edges"] = "SELECT event_type AS elabel, user_id * 32 + 2 AS src, CAST(row_number() OVER (PARTITION BY event_type, user_id ORDER BY event_id) - 1 AS INTEGER) AS ordinal, event_id * 32 + 7 AS dst FROM events"
    o["stream_number_edges"] = "SELECT event_type AS elabel, user_id * 32 + 2 AS src, count(*) AS edges, count(*) AS ordinals, CAST(count(*) - 1 AS INTEGER) AS last, min(event_id) * 32 + 7 AS least_dst, CAST(sum(event_id * 32 + 7) AS BIGINT) AS dst_sum FROM events GROUP BY 1, 2"
    o["stream_click_purchase"] = "SELECT a.user_id, a.event_id AS click_id, b.event_id AS purchase_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 1 HOUR"
    o["stream_dedup"] = "SELECT event_id, event_type FROM events"
    return o
