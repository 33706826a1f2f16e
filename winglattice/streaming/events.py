"""Streams over the events table: windowed edges, sessions, duplicates, running counts, and the same as batch queries."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def batch_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return with_item(spark.read.parquet(f"{sf_dir}/events.parquet"))


def stream_events(spark: SparkSession, sf_dir: str, name: str = "events.parquet") -> DataFrame:
    """The events file as a stream; its time stamps become instants, which watermarks need."""
    raw = spark.readStream.schema(EVENTS).option("pathGlobFilter", name).parquet(sf_dir)
    return with_item(raw)


def with_item(df: DataFrame) -> DataFrame:
    return df.withColumn("ts", F.col("ts").cast("timestamp")).withColumn("item", F.get_json_object("props", "$.k").cast("long")).withColumn("cents", F.floor(F.col("value") * 100 + 0.5).cast("long"))


def _start(w="window"):
    return F.unix_seconds(F.col(f"{w}.start")).alias("start_s")


def tumbling_edges(ev: DataFrame, size: str = "1 day", late: str = "1 day") -> DataFrame:
    """(start_s, l, r, n, w): edges of users and items in each window."""
    g = ev.withWatermark("ts", late).groupBy(F.window("ts", size), F.col("user_id").alias("l"), F.col("item").alias("r"))
    return g.agg(F.count(F.lit(1)).alias("n"), F.sum("cents").alias("w")).select(_start(), "l", "r", "n", "w")


def sliding_edges(ev: DataFrame, size: str = "7 days", step: str = "1 day", late: str = "1 day") -> DataFrame:
    g = ev.withWatermark("ts", late).groupBy(F.window("ts", size, step), F.col("user_id").alias("l"))
    return g.agg(F.count(F.lit(1)).alias("n"), F.sum("cents").alias("w")).select(_start(), "l", "n", "w")


def session_edges(ev: DataFrame, gap: str = "30 minutes", late: str = "1 day") -> DataFrame:
    g = ev.withWatermark("ts", late).groupBy(F.session_window("ts", gap), F.col("user_id").alias("l"))
    return g.agg(F.count(F.lit(1)).alias("n"), F.sum("cents").alias("w")).select(_start("session_window"), F.unix_seconds(F.col("session_window.end")).alias("end_s"), "l", "n", "w")


def dedupe(ev: DataFrame, late: str = "1 day") -> DataFrame:
    return ev.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"]) if ev.isStreaming else ev.dropDuplicates(["event_id"])


def with_static(ev: DataFrame, static: DataFrame, on: str) -> DataFrame:
    """A stream joined with a table that doesn't change."""
    return ev.join(static, on)


def click_to_purchase(clicks: DataFrame, purchases: DataFrame, within_s: int = 3600, late: str = "1 day") -> DataFrame:
    """Pairs of a click and a purchase of one user at most ``within_s`` later: an interval join with watermarks on both sides."""
    c = clicks.where("event_type = 'click'").withWatermark("ts", late).select(F.col("event_id").alias("click_id"), F.col("user_id").alias("cu"), F.col("ts").alias("ct"), F.col("item").alias("click_item"))
    p = purchases.where("event_type = 'purchase'").withWatermark("ts", late).select(F.col("event_id").alias("purchase_id"), "user_id", F.col("ts").alias("pt"), F.col("item").alias("purchase_item"))
    return c.join(p, F.expr(f"cu = user_id AND pt >= ct AND pt <= ct + interval {within_s} seconds")).select("click_id", "purchase_id", "user_id", "click_item", "purchase_item")


def running_hits(winners: DataFrame) -> DataFrame:
    """Streaming winners (trial, l1, l2, r1, r2, w) -> running hits of each butterfly, kept as explicit state."""
    import pandas as pd

    def update(key, frames, state):
        seen = state.get[0] if state.exists else 0
        w = None
        for pdf in frames:
            seen += len(pdf)
            w = int(pdf["w"].iloc[0]) if w is None and len(pdf) else w
        state.update((seen,))
        yield pd.DataFrame({"l1": [key[0]], "l2": [key[1]], "r1": [key[2]], "r2": [key[3]], "w": [w], "hits": [seen]})

    return winners.groupBy("l1", "l2", "r1", "r2").applyInPandasWithState(update, "l1 bigint, l2 bigint, r1 bigint, r2 bigint, w bigint, hits bigint", "hits bigint", "update", "NoTimeout")


def refresh_leaders(edges_stream: DataFrame, out_dir: str, n_prepare: int = 10, n_estimate: int = 500, seed: str = "42"):
    """A writer that, with every micro-batch of edges, estimates leaders anew and writes them under the batch's number; a batch
    that runs again overwrites its own folder."""
    from ..plans.engine import two_phase_leaders

    def each(batch: DataFrame, number: int) -> None:
        if batch.limit(1).count():
            two_phase_leaders(batch.persist(), n_prepare, "shared", n_estimate, seed).write.mode("overwrite").parquet(f"{out_dir}/batch={number}")
            batch.unpersist()

    return edges_stream.writeStream.foreachBatch(each)


def late_counter(ev: DataFrame, after: str = "1 day", buckets: int = 16) -> DataFrame:
    """Running counts (bucket, rows, late) of a stream: late rows lie below the watermark of that delay when they come.

    Rows are dealt to buckets by event id, so no task sees more than its share; sums over buckets give the totals. Run it in
    update mode. Nothing is dropped: a stateless or stateful query beside it decides what to do with late rows.
    """
    import pandas as pd

    def update(key, frames, state):
        rows, late = state.get if state.exists else (0, 0)
        mark = pd.Timestamp(state.getCurrentWatermarkMs(), unit="ms")
        for pdf in frames:
            rows += len(pdf)
            late += int((pdf["ts"] < mark).sum())
        state.update((rows, late))
        yield pd.DataFrame({"bucket": [key[0]], "rows": [rows], "late": [late]})

    dealt = ev.withWatermark("ts", after).select("ts", F.pmod(F.xxhash64("event_id"), F.lit(buckets)).cast("int").alias("bucket"))
    return dealt.groupBy("bucket").applyInPandasWithState(update, "bucket int, rows bigint, late bigint", "rows bigint, late bigint", "update", "NoTimeout")


def sessions_by_window(ev: DataFrame, gap_s: int = 1800) -> DataFrame:
    """Sessions with lag and a running sum, for engines without session windows."""
    order = Window.partitionBy("user_id").orderBy("ts", "event_id")
    t = F.unix_micros("ts")
    fresh = F.coalesce((t - F.lag(t).over(order) >= gap_s * 1_000_000).cast("int"), F.lit(1))
    s = ev.withColumn("_new", fresh).withColumn("_s", F.sum("_new").over(order))
    return s.groupBy("user_id", "_s").agg(F.count(F.lit(1)).alias("n"), F.sum("cents").alias("w")).select(F.col("user_id").alias("l"), "n", "w")
