"""Streaming twins over the event table: windows, sessions, duplicates, running summaries, drift and joins.

Event times load without a zone; they become instants first.  Each transformation also runs on a batch, which is what the
streams are tested against.
"""

from __future__ import annotations

from collections.abc import Iterator
from pathlib import Path

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from redundancy_lens.functions.info import bracket, settled
from redundancy_lens.operators import encode, leaves
from redundancy_lens.sources.tables import kept, shared_folder


def instants(events: DataFrame) -> DataFrame:
    return events.withColumn("ts", F.col("ts").cast("timestamp"))


def event_stream(spark: SparkSession, folder: str, schema, files_per_trigger: int = 1) -> DataFrame:
    return instants(spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(folder))


def windowed_rtr(events: DataFrame, attrs: list[str], window: str, slide: str | None = None, delay: str = "1 hour", exact: bool = False) -> DataFrame:
    """(start, n, n_distinct, rtr) of each window. Streams need the sketch; ``exact`` is for batches."""
    key = F.xxhash64(*(F.coalesce(F.col(a).cast("string"), F.lit("\x1e")) for a in attrs))
    marked = (events.withWatermark("ts", delay) if events.isStreaming else events).withColumn("_k", key)
    n_distinct = F.count_distinct("_k") if exact else F.approx_count_distinct("_k", 0.01)
    out = marked.groupBy(F.window("ts", window, slide) if slide else F.window("ts", window)).agg(F.count(F.lit(1)).alias("n"), n_distinct.alias("n_distinct"))
    return out.select(F.col("window.start").alias("start"), "n", "n_distinct", (1 - F.least("n_distinct", "n") / F.col("n")).alias("rtr"))


def session_profile(events: DataFrame, gap: str = "30 minutes", delay: str = "1 hour") -> DataFrame:
    """(user_id, start, n, total): sessions of each user."""
    marked = events.withWatermark("ts", delay) if events.isStreaming else events
    out = marked.groupBy("user_id", F.session_window("ts", gap)).agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total"))
    return out.select("user_id", F.col("session_window.start").alias("start"), "n", "total")


def dedup(events: DataFrame, keys: list[str], delay: str = "1 hour") -> DataFrame:
    if events.isStreaming:
        return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(keys)
    return events.dropDuplicates(keys)


def summary_of(events: DataFrame, by: str = "event_type", coord: str = "props") -> DataFrame:
    """(cluster, coord, n): counts whose quotients are the summaries; they add over batches."""
    return events.groupBy(F.col(by).alias("cluster"), F.coalesce(F.col(coord).cast("string"), F.lit("\x1e")).alias("coord")).agg(F.count(F.lit(1)).alias("n"))


def stream_summaries(stream: DataFrame, state_path: str, checkpoint: str, by: str = "event_type", coord: str = "props") -> StreamingQuery:
    """Each batch's counts go to a folder of their own named by the batch, so a replayed batch overwrites itself."""

    def write(batch: DataFrame, batch_id: int) -> None:
        summary_of(batch, by, coord).write.mode("overwrite").parquet(f"{state_path}/batch={batch_id}")

    return stream.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def weighted_objects(cell: DataFrame) -> DataFrame:
    """(obj, p, members, coords, joint) of a batch's tuples by weight, not by share: what is kept over batches must add up."""
    rows = leaves.object_rows(cell)
    weighted = rows.withColumn("joint", F.transform("joint", lambda x: x * F.col("members") / F.col("p")))
    return weighted.select("obj", F.col("members").cast("double").alias("p"), "members", "coords", "joint")


def stream_leaves(stream: DataFrame, key: list[str], attrs: list[str], state_path: str, checkpoint: str, max_leaves: int = 50, parts: int = 4) -> StreamingQuery:
    """Leaf summaries kept over a stream, at most ``max_leaves``: each batch's tuples become leaves, which are merged with those stored before.

    A batch writes ``leaves/batch=<id>`` from what the batch before it wrote, and the drift of its clusters of the first attribute against
    all earlier batches to ``drift/batch=<id>``; a replayed batch reads the same state and overwrites its own folders.
    """

    def write(batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        rows = kept(batch, "batch")
        cell = encode.cells(encode.with_tuple_id(rows, key), attrs=attrs)
        built = leaves.build_leaves(weighted_objects(cell), 0.0, 1.0, max_leaves=max_leaves, parts=parts)
        counts = summary_of(rows, attrs[0], attrs[1])
        if batch_id:
            stored = spark.read.parquet(f"{state_path}/leaves/batch={batch_id - 1}").select(*built.columns)
            before = spark.read.parquet(*(f"{state_path}/counts/batch={i}" for i in range(batch_id))).groupBy("cluster", "coord").agg(F.sum("n").alias("n"))
            drift(counts, before).write.mode("overwrite").parquet(f"{state_path}/drift/batch={batch_id}")
            named = lambda df, head: df.withColumn("cluster", F.concat(F.lit(head), "cluster"))  # noqa: E731  stored ones first
            built = leaves.merge_leaves(named(stored, "a").unionByName(named(built, "b")), max_leaves)
        built.write.mode("overwrite").parquet(f"{state_path}/leaves/batch={batch_id}")
        counts.write.mode("overwrite").parquet(f"{state_path}/counts/batch={batch_id}")

    return stream.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def stored_leaves(spark: SparkSession, state_path: str) -> DataFrame:
    """The leaves after the last batch: (batch, cluster, p, members, coords, joint)."""
    every = spark.read.parquet(f"{state_path}/leaves")
    last = every.agg(F.max("batch")).first()[0]
    return every.where(F.col("batch") == last)


def stored_summary(spark: SparkSession, state_path: str) -> DataFrame:
    return spark.read.parquet(state_path).groupBy("cluster", "coord").agg(F.sum("n").alias("n"))


def drift(now: DataFrame, before: DataFrame) -> DataFrame:
    """(cluster, loss): information lost by merging a cluster's new counts with its stored ones, both halves of equal mass."""
    def masses(df: DataFrame, name: str) -> DataFrame:
        total = df.groupBy("cluster").agg(F.sum("n").alias("t"))
        return df.join(total, "cluster").select("cluster", "coord", (0.5 * F.col("n") / F.col("t")).alias(name))

    both = masses(now, "x").join(masses(before, "y"), ["cluster", "coord"])
    shared = both.groupBy("cluster").agg(F.sum(bracket(F.col("x"), F.col("y"))).alias("s"))
    names = now.select("cluster").distinct().join(before.select("cluster").distinct(), "cluster")
    return names.join(shared, "cluster", "left").select("cluster", settled(F.lit(1.0) - F.coalesce("s", F.lit(0.0))).alias("loss"))


def stateful_summary(stream: DataFrame, delay: str = "1 hour", idle_ms: int = 3_600_000) -> DataFrame:
    """(user_id, n, total) of each user, kept in state between batches and given out when it changes.

    A user idle for ``idle_ms`` of event time is forgotten once the watermark has passed, so state is bounded by the active users.
    """

    def update(key, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        n, total, last = state.get if state.exists else (0, 0.0, 0)
        for pdf in frames:
            n, total = n + len(pdf), total + float(pdf["value"].sum())
            last = max(last, int(pdf["ts"].max().timestamp() * 1000))
        state.update((n, total, last))
        state.setTimeoutTimestamp(max(last, state.getCurrentWatermarkMs()) + idle_ms)
        yield pd.DataFrame([(key[0], n, total)], columns=["user_id", "n", "total"])

    marked = stream.withWatermark("ts", delay).select("user_id", "ts", "value")
    return marked.groupBy("user_id").applyInPandasWithState(update, "user_id long, n long, total double", "n long, total double, last long", "update", GroupStateTimeout.EventTimeTimeout)


def run_counting_late(df: DataFrame) -> tuple[DataFrame, int]:
    """Run an appending stream to its end: what it wrote, and the rows that came too late for its watermark."""
    spark = df.sparkSession
    out, checkpoint = shared_folder(spark, "stream-out"), shared_folder(spark, "stream-state")
    query = df.writeStream.format("parquet").option("path", out).option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(df.schema).parquet(out), late_rows(query)


def late_rows(query: StreamingQuery) -> int:
    """Rows a finished query dropped behind its watermark."""
    return sum(int(op.get("numRowsDroppedByWatermark", 0)) for p in query.recentProgress for op in p["stateOperators"])


def enrich(stream: DataFrame, static: DataFrame, on: str) -> DataFrame:
    return stream.join(static, on, "left")


def pair_within(a: DataFrame, b: DataFrame, key: str, within: str, delay: str = "1 hour") -> DataFrame:
    """(key, ts_a, ts_b): rows of both sides with b at most ``within`` after a."""
    x, y = (df.withWatermark("ts", delay) if df.isStreaming else df for df in (a, b))
    x, y = x.select(F.col(key), F.col("ts").alias("ts_a")), y.select(F.col(key).alias("_k"), F.col("ts").alias("ts_b"))
    return x.join(y, (F.col(key) == F.col("_k")) & (F.col("ts_b") > F.col("ts_a")) & (F.col("ts_b") <= F.col("ts_a") + F.expr(f"INTERVAL {within}"))).drop("_k")


def run_to_table(df: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream to the end of what is there and return what it wrote: for tests and the catalogue."""
    spark = df.sparkSession
    out, checkpoint = shared_folder(spark, "stream-out"), shared_folder(spark, "stream-state")
    if mode == "append":
        df.writeStream.format("parquet").option("path", out).option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(df.schema).parquet(out)

    def write(batch: DataFrame, batch_id: int) -> None:
        batch.withColumn("batch", F.lit(batch_id)).write.mode("overwrite").parquet(f"{out}/part={batch_id}")

    df.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(out)


def folder_of(sf_dir: str, table: str = "events") -> str:
    return str(Path(sf_dir) / f"{table}.parquet") if "://" not in sf_dir else f"{sf_dir}/{table}.parquet"
