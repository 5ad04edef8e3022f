"""Structured Streaming around the same data: windows, watermarks, joins, state, and incremental mining.

Each function runs a bounded stream (available-now trigger) to its end and returns what the sink holds. Tables arrive as
several files in order, one micro-batch each. Sinks are Parquet folders named by batch id in the shared folder, so a batch
that is replayed replaces itself and nothing is gathered in the driver.
"""

from __future__ import annotations

import json
from collections.abc import Callable, Iterator
from functools import reduce

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from utilseq.functions.threshold import Threshold
from utilseq.operators import bounds, globalmine, localmine, utility
from utilseq.session import scratch_path

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"
SLICES = 3


def arrivals(rows: DataFrame, part: Column, slices: int = SLICES) -> DataFrame:
    """``rows`` as a stream of ``slices`` micro-batches: those whose ``part`` is 0 arrive first, then 1, and so on.

    Each slice is written as one file, in turn; the source takes one file per trigger.
    """
    spark, path = rows.sparkSession, scratch_path(rows.sparkSession, "arrivals")
    numbered = rows.withColumn("arrival_slice", part)
    for k in range(slices):
        numbered.where(F.col("arrival_slice") == k).drop("arrival_slice").coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(path)


def events(spark: SparkSession, sf_dir: str, part: Column | None = None, slices: int = SLICES) -> DataFrame:
    """The event table as a stream with an event-time column Spark can watermark (UTC instants), in the order of time."""
    rows = spark.read.schema(EVENTS).parquet(f"{sf_dir}/events.parquet")
    if part is None:
        cuts = rows.select(F.percentile_approx(F.unix_micros(F.col("ts").cast("timestamp")), [k / SLICES for k in range(1, SLICES)], 1000).alias("c")).first()["c"] or []
        at = F.unix_micros(F.col("ts").cast("timestamp"))
        part = sum((F.when(at > c, 1).otherwise(0) for c in cuts), F.lit(0))
    return arrivals(rows, part, slices).withColumn("ts", F.col("ts").cast("timestamp"))


def _run(df: DataFrame, mode: str) -> DataFrame:
    """Run to the end and return the sink's rows: all batches, or the last one where each holds the complete result."""
    spark, path, seen = df.sparkSession, scratch_path(df.sparkSession, "stream-sink"), []

    def put(rows: DataFrame, batch: int) -> None:
        rows.write.mode("overwrite").parquet(f"{path}/batch={batch:06d}")
        seen.append(batch)

    df.writeStream.foreachBatch(put).outputMode(mode).option("checkpointLocation", scratch_path(spark, "stream")).trigger(availableNow=True).start().awaitTermination()
    if not seen:
        return spark.createDataFrame([], df.schema)
    held = [max(seen)] if mode == "complete" else sorted(set(seen))
    return spark.read.schema(df.schema).parquet(*[f"{path}/batch={b:06d}" for b in held])


def tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    agg = events(spark, sf_dir).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day"), "event_type").agg(F.count("*").alias("n"))
    return _run(agg, "complete").select(F.col("window.start").cast("timestamp_ntz").alias("day"), "event_type", "n")


def sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    agg = events(spark, sf_dir).groupBy(F.window("ts", "2 days", "1 day")).agg(F.count("*").alias("n"))
    return _run(agg, "complete").select(F.col("window.start").cast("timestamp_ntz").alias("day"), "n")


def sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sessions per user: gaps of six hours close one."""
    agg = events(spark, sf_dir).groupBy("user_id", F.session_window("ts", "6 hours")).agg(F.count("*").alias("n"))
    return _run(agg, "complete").groupBy("user_id").agg(F.count("*").alias("sessions"), F.sum("n").alias("events"))


def deduplicated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One event per (user, type) of each key seen within the watermark."""
    kept = events(spark, sf_dir).withWatermark("ts", "60 days").dropDuplicatesWithinWatermark(["user_id", "event_type"])
    return _run(kept.select("user_id", "event_type"), "append")


def running_item_utility(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Stream-static join with per-type weights, then a running total."""
    weights = spark.read.schema(EVENTS).parquet(f"{sf_dir}/events.parquet").groupBy("event_type").agg(F.countDistinct("user_id").alias("weight"))
    joined = events(spark, sf_dir).join(weights, "event_type")
    return _run(joined.groupBy("event_type").agg(F.sum("weight").alias("utility")), "complete")


def purchase_after_click(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Stream-stream interval join: a user's later event of another type within one hour."""
    left = events(spark, sf_dir).withWatermark("ts", "1 hour").select("user_id", F.col("ts").alias("t1"), F.col("event_id").alias("a"), F.col("event_type").alias("x"))
    right = events(spark, sf_dir).withWatermark("ts", "1 hour").select(F.col("user_id").alias("u2"), F.col("ts").alias("t2"), F.col("event_id").alias("b"), F.col("event_type").alias("y"))
    cond = F.expr("user_id = u2 and t2 > t1 and t2 <= t1 + interval 1 hour and x <> y")
    return _run(left.join(right, cond).select("a", "b"), "append")


def stateful_sequences(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(user_id, n, path): every user's event types in the order of time, built as arbitrary state over micro-batches."""
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def step(key, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        held = json.loads(state.get[0]) if state.exists else []
        for b in batches:
            held += zip(b["at"].tolist(), b["event_id"].tolist(), b["event_type"].tolist(), strict=True)
        held = sorted(map(tuple, held))
        state.update((json.dumps(held),))
        yield pd.DataFrame({"user_id": [key[0]], "n": [len(held)], "path": [">".join(x[2] for x in held)]})

    rows = events(spark, sf_dir).select("user_id", "event_id", "event_type", F.unix_micros("ts").alias("at"))
    out = rows.groupBy("user_id").applyInPandasWithState(step, "user_id bigint, n bigint, path string", "held string", "update", GroupStateTimeout.NoTimeout)
    return _run(out, "update").groupBy("user_id").agg(F.max(F.struct("n", "path")).alias("x")).select("user_id", "x.n", "x.path")


def late_rows_dropped(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Windows closed by the watermark in append mode; rows that come after it no longer count.

    Every tenth event (by id) is delivered last, long after the watermark has passed its day. A batch drops what the
    watermark of the batch before it had passed, and that one runs with the events before it: so the latest event comes
    alone, and a batch without rows carries its watermark to the late ones.
    """
    half = "(select percentile_approx(unix_micros(cast(ts as timestamp)), 0.5, 1000) from {e})"
    spark.read.schema(EVENTS).parquet(f"{sf_dir}/events.parquet").createOrReplaceTempView("utilseq_late_events")
    last = "(select max(ts) from utilseq_late_events where event_id % 10 <> 0)"
    part = F.expr(f"case when event_id % 10 = 0 then 4 when ts = {last} then 2 when unix_micros(cast(ts as timestamp)) > {half.format(e='utilseq_late_events')} then 1 else 0 end")
    agg = events(spark, sf_dir, part, 5).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day")).agg(F.count("*").alias("n"))
    return _run(agg, "append").select(F.col("window.start").cast("timestamp_ntz").alias("day"), "n")


class IncrementalMiner:
    """Mining over arriving partitions: utilities of disjoint partitions add, so a new batch is one more partition.

    ``add`` mines the batch locally and keeps its cells and local rows under the batch's id; a batch that comes again
    replaces itself. ``answers`` completes all pending pairs.
    """

    def __init__(self, threshold, max_len: int | None = None):
        self.threshold, self.max_len = Threshold.of(threshold), max_len
        self.held: dict[int, tuple[DataFrame, DataFrame]] = {}

    def add(self, cells: DataFrame, batch: int) -> None:
        cells = cells.withColumn("pid", F.lit(batch).cast("int")).select("seq", "pid", "e", "item", "u").checkpoint()
        total = cells.agg(F.sum("u")).first()[0]
        if not total:
            return
        share = self.threshold.resolve(total)
        mined = localmine.patterns_of(localmine.span(cells, {batch: share.min_util(total)}, max_len=self.max_len)).checkpoint()
        self.held[batch] = (cells, mined)

    def answers(self) -> DataFrame | None:
        """(pattern, utility), or None before the first rows."""
        if not self.held:
            return None
        cells, local = (reduce(DataFrame.unionByName, (h[k] for h in self.held.values())) for k in (0, 1))
        totals = utility.totals(cells).select("pid", "total").checkpoint()
        total = totals.agg(F.sum("total")).first()[0]
        chosen = bounds.candidates(local, totals, self.threshold.resolve(total), total).checkpoint()
        filled = globalmine.fill(cells, globalmine.pending(chosen, totals, local, cells.select("pid", "item").distinct()))
        return globalmine.finish(chosen, filled, F.col("utility") >= self.threshold.min_util(total))


def mine_stream(stream: DataFrame, to_cells: Callable[[DataFrame], DataFrame], threshold, max_len: int | None = None) -> DataFrame:
    """foreachBatch: every micro-batch of closed sequences becomes a partition of the incremental miner."""
    miner = IncrementalMiner(threshold, max_len)
    query = stream.writeStream.foreachBatch(lambda df, batch: miner.add(to_cells(df), batch)).option("checkpointLocation", scratch_path(stream.sparkSession, "mine")).trigger(availableNow=True).start()
    query.awaitTermination()
    found = miner.answers()
    return stream.sparkSession.createDataFrame([], "pattern string, utility bigint") if found is None else found
