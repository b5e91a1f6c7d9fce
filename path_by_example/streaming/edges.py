"""The dynamic graph as a stream: edges from events, windows, late data and queries on snapshots."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupStateTimeout

from path_by_example.scratch import new_path

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"
EDGES = "src long, dst long, label string, ts timestamp"


def event_stream(spark: SparkSession, folder: str, late: str = "1 hour", files_per_batch: int = 1) -> DataFrame:
    """Events with ``k`` from Parquet files that appear in a folder."""
    rows = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_batch).parquet(folder)
    return rows.withColumn("k", F.get_json_object("props", "$.k")).withWatermark("ts", late)


def without_replays(events: DataFrame) -> DataFrame:
    """Each event once, within the watermark."""
    return events.dropDuplicatesWithinWatermark(["event_id"])


def derive_edges(events: DataFrame, idle: str | None = None) -> DataFrame:
    """An edge for every event whose ``k`` was seen before: from the user before, at this event's time.

    State is the last event of a ``k``. Events of a batch are taken in order of (ts, event_id); one older
    than the state is late and makes no edge. ``idle`` (milliseconds as text) drops the state of quiet keys.
    """

    def step(key, batches, state):
        if state.hasTimedOut:
            state.remove()
            return
        last = state.get if state.exists else None
        rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        out = []
        for r in rows.itertuples():
            mark = (r.ts.value // 1000, r.event_id)
            if last is not None and mark <= (last[0], last[1]):
                continue
            if last is not None and last[2] != r.user_id:
                out.append((last[2], r.user_id, last[3], r.ts))
            last = (mark[0], r.event_id, r.user_id, r.event_type)
        state.update(last)
        if idle:
            state.setTimeoutDuration(int(idle))
        yield pd.DataFrame(out, columns=["src", "dst", "label", "ts"])

    timeout = GroupStateTimeout.ProcessingTimeTimeout if idle else GroupStateTimeout.NoTimeout
    keyed = events.filter("k is not null").select("k", "event_id", "ts", "user_id", "event_type")
    return keyed.groupBy("k").applyInPandasWithState(step, EDGES, "micros long, event_id long, user_id long, event_type string", "append", timeout)


def edge_counts(events: DataFrame, kind: str = "tumbling", size: str = "1 hour", slide: str = "15 minutes") -> DataFrame:
    """(start, end, event_type, n) by tumbling, sliding or session windows."""
    span = {"tumbling": lambda: F.window("ts", size), "sliding": lambda: F.window("ts", size, slide), "session": lambda: F.session_window("ts", size)}[kind]()
    counts = events.groupBy(span.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return counts.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "event_type", "n")


def with_nodes(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """Stream joined with a table: the label of the node entered."""
    return edges.join(nodes.select(F.col("id").alias("dst"), F.col("label").alias("node")), "dst", "left")


def consecutive_pairs(events: DataFrame, within: str = "1 hour") -> DataFrame:
    """Stream joined with itself: pairs of events of one ``k`` at most ``within`` apart.

    Spans of that width are part of the key, so an event meets those of two spans and not all of its ``k``;
    the later event lies in one span, so a pair is found once.
    """
    end = F.col("t1") + F.expr(f"INTERVAL {within}")
    width = F.expr(f"unix_micros(timestamp_micros(0) + INTERVAL {within})")
    span = lambda at: F.floor(F.unix_micros(at) / width)
    a = events.select(F.col("k"), F.col("ts").alias("t1"), F.col("event_id").alias("e1"), F.col("user_id").alias("src"))
    a = a.withColumn("span", F.explode(F.sequence(span(F.col("t1")), span(end))))
    b = events.select(F.col("k").alias("k2"), F.col("ts").alias("t2"), F.col("event_id").alias("e2"), F.col("user_id").alias("dst"))
    b = b.withColumn("span2", span(F.col("t2")))
    near = (F.col("k") == F.col("k2")) & (F.col("span") == F.col("span2")) & (F.col("t2") > F.col("t1")) & (F.col("t2") <= end)
    return a.join(b, near).select("src", "dst", "t1", "t2", "e1", "e2")


def append_edges(edges: DataFrame, path: str, after: Callable[[SparkSession, int], None] | None = None) -> StreamingQuery:
    """Append each batch to a Parquet table, partitioned by label, then call ``after`` with the batch number.

    A batch is a folder named by its number and is overwritten when the batch is run again.
    """

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").partitionBy("label").parquet(f"{path}/batch={number}")
        if after:
            after(batch.sparkSession, number)

    spark = edges.sparkSession
    return edges.writeStream.foreachBatch(put).option("checkpointLocation", new_path(spark, "stream")).trigger(availableNow=True).start()


def table_stream(spark: SparkSession, sf_dir: str, late: str = "1 hour") -> DataFrame:
    """The given event table as a stream, with ``k``."""
    from path_by_example.shipping import ship

    ship(spark)
    rows = spark.readStream.schema(EVENTS).option("pathGlobFilter", "events.parquet").option("recursiveFileLookup", "true").parquet(sf_dir)
    return rows.withColumn("k", F.get_json_object("props", "$.k")).withWatermark("ts", late)


#: State of joins in RocksDB within bounded memory: rows of two sides that wait for each other fill a heap.
ON_DISK = {
    "spark.sql.streaming.stateStore.providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider",
    "spark.sql.streaming.stateStore.rocksdb.boundedMemoryUsage": "true",
    "spark.sql.streaming.stateStore.rocksdb.changelogCheckpointing.enabled": "true",
}


def kept(stream: DataFrame, spark: SparkSession, settings: dict[str, str] | None = None) -> DataFrame:
    """Run a stream over what is there, append its rows to a table and read that; ``settings`` hold for this stream alone."""
    path = new_path(spark, "stream-rows")
    before = {k: spark.conf.get(k, None) for k in settings or {}}
    try:
        for k, v in (settings or {}).items():
            spark.conf.set(k, v)
        started = stream.writeStream.format("parquet").option("path", path).option("checkpointLocation", new_path(spark, "stream")).outputMode("append").trigger(availableNow=True).start()
        started.awaitTermination()
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)
    return spark.read.schema(stream.schema).parquet(path)


def to_memory(df: DataFrame, name: str, mode: str = "append") -> StreamingQuery:
    spark = df.sparkSession
    return df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", new_path(spark, "stream")).trigger(availableNow=True).start()


def late_rows(query: StreamingQuery) -> int:
    """Rows that came after the watermark, over the reported batches."""
    return sum(op.numRowsDroppedByWatermark for p in query.recentProgress for op in p.stateOperators)


def edges_by_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All edges of the dynamic graph, derived by the stateful stream over the event table."""
    from path_by_example.shipping import ship

    ship(spark)
    path = new_path(spark, "edges")
    rows = spark.readStream.schema(EVENTS).option("pathGlobFilter", "events.parquet").option("recursiveFileLookup", "true").parquet(sf_dir)
    append_edges(derive_edges(rows.withColumn("k", F.get_json_object("props", "$.k"))), path).awaitTermination()
    return spark.read.option("basePath", path).parquet(path).select("src", "dst", "label", "ts").distinct()
