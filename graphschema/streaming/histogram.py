"""Structured Streaming: signature histograms, windows, late rows, drift alarms, stream-static typing and re-clustering."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle, StreamingQuery

from ..operators.signature import signature_id

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def event_stream(spark: SparkSession, folder: str, files_per_batch: int = 1) -> DataFrame:
    """Events as they arrive in a folder; ts as a timestamp with zone, which watermarks need."""
    raw = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_batch).parquet(folder)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def event_nodes(events: DataFrame) -> DataFrame:
    """Rows of the activity graph's event nodes, with their time: works on streams and on tables alike."""
    kind, k = F.col("event_type"), F.get_json_object("props", "$.k").cast("int")
    keys = F.array_compact(F.array(F.when((k < 50) & (F.col("value") > 100), F.lit("flag")), F.when(k < 50, F.lit("k")), F.when(kind == "error", F.lit("severity")), F.lit("ts"), F.when(kind.isin("purchase", "view"), F.lit("value"))))
    labels = F.array_sort(F.array(F.lit("Event"), F.initcap(kind)))
    return events.select(F.concat_ws(":", F.lit("event"), F.col("event_id").cast("string")).alias("node_id"), labels.alias("labels"), keys.alias("keys"), "ts", "user_id")


def running_histogram(nodes: DataFrame) -> DataFrame:
    """labels, keys, cnt so far; state is one row for each signature."""
    return nodes.groupBy("labels", "keys").agg(F.count("*").alias("cnt"))


def windowed(nodes: DataFrame, width: str = "1 day", slide: str | None = None, late: str = "1 day") -> DataFrame:
    """Signature counts in tumbling or sliding windows; rows later than the watermark are dropped and counted by the query's progress."""
    if nodes.isStreaming:
        nodes = nodes.withWatermark("ts", late)
    return nodes.groupBy(F.window("ts", width, slide) if slide else F.window("ts", width), "labels", "keys").agg(F.count("*").alias("cnt"))


def sessions(nodes: DataFrame, gap: str = "30 minutes", late: str = "1 day") -> DataFrame:
    """Signature counts in sessions of a user."""
    if nodes.isStreaming:
        nodes = nodes.withWatermark("ts", late)
    return nodes.groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("cnt"))


def deduplicated(nodes: DataFrame, late: str = "1 day") -> DataFrame:
    """Each node id once within the watermark: state is dropped with it."""
    return nodes.withWatermark("ts", late).dropDuplicatesWithinWatermark(["node_id"])


class FirstSeen(StatefulProcessor):
    """Emits each signature of a root the first time it comes up."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.known = handle.getMapState("known", "sig bigint", "n bigint")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        fresh: dict[int, int] = {}
        for frame in rows:
            for sig in frame.sig_id:
                sig = int(sig)
                if sig not in fresh and not self.known.containsKey((sig,)):
                    fresh[sig] = 1
                    self.known.updateValue((sig,), (1,))
        if fresh:
            yield pd.DataFrame({"root": [key[0]] * len(fresh), "sig_id": list(fresh)})

    def close(self) -> None:
        pass


def drift_alarm(nodes: DataFrame) -> DataFrame:
    """root, sig_id of signatures not seen before; needs the RocksDB state store."""
    rows = nodes.select(F.explode("labels").alias("root"), signature_id().alias("sig_id"))
    return rows.groupBy("root").transformWithStateInPandas(statefulProcessor=FirstSeen(), outputStructType="root string, sig_id bigint", outputMode="Append", timeMode="None")


def first_seen_with_state(nodes: DataFrame) -> DataFrame:
    """The same alarm with grouped state that any state store holds: a list of known ids for each root."""
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def step(key, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        known = set(state.get[0]) if state.exists else set()
        fresh = sorted({int(s) for f in frames for s in f.sig_id} - known)
        if fresh:
            state.update((sorted(known | set(fresh)),))
        yield pd.DataFrame({"root": [key[0]] * len(fresh), "sig_id": fresh})

    rows = nodes.select(F.explode("labels").alias("root"), signature_id().alias("sig_id"))
    return rows.groupBy("root").applyInPandasWithState(step, "root string, sig_id bigint", "known array<bigint>", "append", GroupStateTimeout.NoTimeout)


def typed(nodes: DataFrame, sig_types: DataFrame) -> DataFrame:
    """Arriving nodes with their current type (null: a signature that discovery has not seen); the types' table is small and static."""
    return nodes.withColumn("sig_id", signature_id()).join(F.broadcast(sig_types.select("sig_id", "type_id")), "sig_id", "left")


def recluster(nodes: DataFrame, each: Callable[[DataFrame, int], None], checkpoint: str) -> StreamingQuery:
    """Runs `each` (histogram, batch) on the running histogram after every batch of what is there; restarts go on from the checkpoint."""
    return running_histogram(nodes).writeStream.outputMode("complete").foreachBatch(each).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def drain(stream: DataFrame, name: str, mode: str, checkpoint: str | None = None) -> StreamingQuery:
    """Runs a stream over all that is there into an in-memory table of the driver: for results of a bounded size (histograms, windows, signatures)."""
    writer = stream.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True)
    if checkpoint:
        writer = writer.option("checkpointLocation", checkpoint)
    q = writer.start()
    q.awaitTermination()
    return q


def drain_to_files(stream: DataFrame, path: str, checkpoint: str) -> DataFrame:
    """Runs an appending stream over all that is there into Parquet files, which the tasks write: for results that grow with the input."""
    stream.writeStream.format("parquet").outputMode("append").option("path", path).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(path)


def dropped_groups(query: StreamingQuery) -> int:
    """Groups that came after the watermark, as the progress of the last batches (spark.sql.streaming.numRecentProgressUpdates) counts them. An aggregation sees the rows of
    a batch already counted by group, so this is not a number of rows unless every row is its own group."""
    return sum(op["numRowsDroppedByWatermark"] for p in query.recentProgress for op in p["stateOperators"])


def kept_and_dropped(query: StreamingQuery, kept: DataFrame, arrived: DataFrame, keys: list[str]) -> DataFrame:
    """kept, dropped: rows that an aggregation by window and file counted, and rows of the groups that it never gave as they came too late.

    A file is read in one batch, so a group of (window, file) is counted or dropped as a whole. kept: keys, cnt as the stream gave them; arrived: the
    same of all files. Raises an error if the progress, where it
    still holds all batches, has counted another number of dropped groups.
    """
    late = arrived.join(kept.select(*keys), keys, "left_anti").agg(F.coalesce(F.sum("cnt"), F.lit(0)).alias("dropped"), F.count("*").alias("groups"))
    row = kept.agg(F.coalesce(F.sum("cnt"), F.lit(0)).alias("kept")).join(late).first()
    every_batch = query.recentProgress and query.recentProgress[0]["batchId"] == 0
    if every_batch and row.groups != (counted := dropped_groups(query)):
        raise ValueError(f"{row.groups} groups are missing, but the stream's progress counts {counted} as late")
    return kept.sparkSession.range(1).select(F.lit(row.kept).cast("bigint").alias("kept"), F.lit(row.dropped).cast("bigint").alias("dropped"))
