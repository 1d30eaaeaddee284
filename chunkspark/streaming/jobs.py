"""Deduplication of arriving files, and windows over the access trace, with Structured Streaming.

The set of known hashes has no bound, so it is a table that each micro-batch is anti-joined with, not
stream state. A batch's rows are written under its batch number, so a batch that is run again after a
failure replaces its own output."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, functions as F

from chunkspark.operators import chunking, dedup
from chunkspark.operators.store import Store
from chunkspark.params import ChunkParams, JobConfig

HASHES = "hash binary, len int, copies long, batch long"


def known(spark: SparkSession, folder: str) -> DataFrame:
    """(hash, len, copies, batch): every hash found so far."""
    try:
        return spark.read.schema(HASHES).parquet(folder)
    except Exception as e:
        if "PATH_NOT_FOUND" not in str(e):
            raise
        return spark.createDataFrame([], HASHES)


def post_processor(folder: str, params: ChunkParams) -> Callable[[DataFrame, int], None]:
    """A foreachBatch function: chunk the batch's files, keep hashes that no earlier batch has."""

    def run(files: DataFrame, batch: int) -> None:
        spark = files.sparkSession
        chunks = chunking.regression(files, params)
        found = dedup.unique(chunks).select("hash", "len", "copies")
        old = known(spark, folder).filter(F.col("batch") != batch)
        found.join(old.select("hash"), "hash", "left_anti").write.mode("overwrite").parquet(f"{folder}/batch={batch}")

    return run


def inline(sink: str, folder: str, params: ChunkParams) -> Callable[[DataFrame, int], None]:
    """The same on the write path: the batch's files are only written to the sink once their hashes are known."""
    dedupe = post_processor(folder, params)

    def run(files: DataFrame, batch: int) -> None:
        dedupe(files, batch)
        files.drop("content").write.mode("overwrite").parquet(f"{sink}/batch={batch}")

    return run


def inline_store(store: Store, params: ChunkParams) -> Callable[[DataFrame, int], None]:
    """Deduplication on the write path: a batch's files are acknowledged once the store holds their new chunks and their stubs.
    A batch that is run again finds its chunks in the store and writes the same stubs."""

    def run(files: DataFrame, batch: int) -> None:
        store.ingest(files, chunking.regression(files, params))

    return run


def arrivals(spark: SparkSession, folder: str, schema: str, job: JobConfig) -> DataFrame:
    """A stream of Parquet files, throttled to some files per trigger."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", job.max_files_per_trigger).parquet(folder)


def run_once(stream: DataFrame, each: Callable[[DataFrame, int], None], checkpoint: str) -> None:
    """Process all that has arrived, in as many batches as the throttle makes, then stop."""
    stream.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()


def ingest_windows(events: DataFrame, window: str, slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """(w, n_events, n_bytes) per window of a stream of (ts TIMESTAMP, n_bytes); later rows than `late` are dropped
    by the watermark."""
    held = F.window("ts", window, slide) if slide else F.window("ts", window)
    return events.withWatermark("ts", late).groupBy(held.alias("w")).agg(F.count("*").alias("n_events"), F.sum("n_bytes").alias("n_bytes"))


def access_bursts(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """(file_no, s, n_events) per session of a stream of (ts, file_no)."""
    return events.withWatermark("ts", late).groupBy("file_no", F.session_window("ts", gap).alias("s")).agg(F.count("*").alias("n_events"))


def recent_distinct(chunks: DataFrame, late: str = "1 hour") -> DataFrame:
    """Hashes seen first within the watermark: bounded state, so only a filter before the table."""
    return chunks.withWatermark("ts", late).dropDuplicatesWithinWatermark(["hash"])


def reads_after_writes(reads: DataFrame, writes: DataFrame, within: str = "1 hour") -> DataFrame:
    """Reads of a file within an interval after a write of it: a stream-stream join with bounded state."""
    r = reads.select(F.col("file_no").alias("read_no"), F.col("ts").alias("read_at")).withWatermark("read_at", within)
    w = writes.select("file_no", F.col("ts").alias("written_at")).withWatermark("written_at", within)
    return r.join(w, F.expr(f"read_no = file_no AND read_at >= written_at AND read_at <= written_at + INTERVAL {within}"))


def arrivals_against(chunks: DataFrame, table: DataFrame) -> DataFrame:
    """A stream of chunks against the static chunk table: is_new per chunk."""
    return chunks.join(table.select("hash", F.lit(False).alias("fresh")), "hash", "left").withColumn("is_new", F.coalesce("fresh", F.lit(True))).drop("fresh")


class IdleTimer:
    """Stateful processor: emits (file_no, idle_since) once a file has seen no event for `idle_ms`."""

    def __init__(self, idle_ms: int = 24 * 3600 * 1000):
        self.idle_ms = idle_ms

    def init(self, handle) -> None:
        self.handle = handle
        self.last = handle.getValueState("last", "at long")

    def handleInputRows(self, key, rows, timer_values):  # noqa: N802  (the interface's name)
        import pandas as pd

        at = max(int(pdf["ts"].astype("datetime64[ms]").astype("int64").max()) for pdf in rows)
        for t in self.handle.listTimers():
            self.handle.deleteTimer(t)
        if self.last.exists():
            at = max(at, self.last.get()[0])
        self.last.update((at,))
        self.handle.registerTimer(at + self.idle_ms)
        yield pd.DataFrame({"file_no": [], "idle_since": []})

    def handleExpiredTimer(self, key, timer_values, expired):  # noqa: N802
        import pandas as pd

        at = self.last.get()[0]
        self.last.clear()
        yield pd.DataFrame({"file_no": [key[0]], "idle_since": [at]})

    def close(self) -> None:
        pass


def idle_files(events: DataFrame, idle_ms: int = 24 * 3600 * 1000, late: str = "1 hour") -> DataFrame:
    """(file_no, idle_since) of a stream of (file_no LONG, ts): files that became old enough to deduplicate."""
    from pyspark.sql.streaming import StatefulProcessor

    processor = type("_Idle", (IdleTimer, StatefulProcessor), {})(idle_ms)
    return events.withWatermark("ts", late).groupBy("file_no").transformWithStateInPandas(processor, "file_no long, idle_since long", "Append", "EventTime")
