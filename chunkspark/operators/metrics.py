"""Cost and accuracy measures over chunk metadata."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window, functions as F

from chunkspark.params import ChunkParams


def benefit(base: DataFrame, better: DataFrame, *by: str) -> DataFrame:
    """(by..., basic, regression, benefit): relative gain of one set of savings over another; null where the
    base saves nothing. Groups that one side lacks appear with a null."""
    a = base.select(*by, F.col("savings").alias("basic"))
    b = better.select(*by, F.col("savings").alias("regression"))
    return a.join(b, list(by), "full").withColumn("benefit", F.round(F.try_divide(F.col("regression"), F.when(F.col("basic") != 0, F.col("basic"))) - 1, 6))


def size_histogram(chunks: DataFrame, bucket: int, *by: str) -> DataFrame:
    """(by..., bucket, n, share)."""
    held = chunks.groupBy(*by, F.floor(F.col("len") / bucket).alias("bucket")).agg(F.count("*").alias("n"))
    return held.withColumn("share", F.round(F.col("n") / F.sum("n").over(Window.partitionBy(*by) if by else Window.partitionBy(F.lit(0))), 6))


def average_size(chunks: DataFrame, *by: str) -> DataFrame:
    """(by..., n_chunks, avg_len, avg_len_cut): mean size of all chunks, and of those that didn't just end their file."""
    return chunks.groupBy(*by).agg(
        F.count("*").alias("n_chunks"), F.round(F.avg("len"), 6).alias("avg_len"), F.round(F.avg(F.when(F.col("cut_kind") != "eof", F.col("len"))), 6).alias("avg_len_cut")
    )


def cut_kinds(chunks: DataFrame, *by: str) -> DataFrame:
    return chunks.groupBy(*by, "cut_kind").agg(F.count("*").alias("n"))


def forced_fraction(chunks: DataFrame, *by: str) -> DataFrame:
    """(by..., windows, forced, measured): share of forced cuts among cuts that weren't the file's end."""
    cut = F.col("cut_kind") != "eof"
    forced = F.col("cut_kind") == "forced"
    out = chunks.groupBy(*by).agg(F.sum(cut.cast("long")).alias("windows"), F.sum(forced.cast("long")).alias("forced"))
    return out.withColumn("measured", F.round(F.try_divide(F.col("forced"), F.col("windows")), 6))


def forced_probability(bits: int | Column, level: int | Column, smax: int | Column, smin: int | Column = 0):
    """Chance that random data has no match of bits - level pattern bits within the room for a cut."""
    if any(isinstance(x, Column) for x in (bits, level, smax, smin)):
        as_col = lambda x: x if isinstance(x, Column) else F.lit(x)
        return F.exp(-(as_col(smax) - as_col(smin)) / F.pow(F.lit(2.0), as_col(bits) - as_col(level)))
    return math.exp(-(smax - smin) / 2 ** (bits - level))


def expected_size(params: ChunkParams) -> float:
    """Mean size of basic chunks on random data."""
    return params.smin + 2**params.bits * (1 - math.exp(-(params.smax - params.smin) / 2**params.bits))


def metadata(chunks: DataFrame, record_bytes: int = 48, *by: str) -> DataFrame:
    """(by..., n_chunks, metadata_bytes, ratio): records and their share of the data."""
    out = chunks.groupBy(*by).agg(F.count("*").alias("n_chunks"), F.sum("len").alias("total_bytes"))
    return out.select(*by, "n_chunks", (F.col("n_chunks") * record_bytes).alias("metadata_bytes"), F.round(F.col("n_chunks") * record_bytes / F.col("total_bytes"), 6).alias("ratio"))


def disk_share(replayed: DataFrame) -> DataFrame:
    """replayed (index.replay) with the shares of lookups that read the log, and that read it in vain."""
    return replayed.withColumn("disk_share", F.round(F.col("disk_reads") / F.col("lookups"), 6)).withColumn("false_share", F.round(F.col("false_reads") / F.col("lookups"), 6))


def reads_per_thousand(series: DataFrame) -> DataFrame:
    """(partition, median, p75): log reads per thousand lookups over runs of lookups (index.read_series). Stands for the
    disk queue, which Spark can't see."""
    rate = F.col("disk_reads") * 1000 / F.col("lookups")
    return series.groupBy("partition").agg(F.percentile_approx(rate, 0.5).alias("median"), F.percentile_approx(rate, 0.75).alias("p75"))


def reduction(memory: DataFrame) -> DataFrame:
    """(config, peak_bytes, reduction): how many times less memory each configuration of index.memory_model needs than
    the full index over everything."""
    most = F.max("peak_bytes").over(Window.partitionBy(F.lit(0)))
    return memory.select("config", "peak_bytes", F.round(most / F.col("peak_bytes"), 6).alias("reduction"))


def cpu_share(cpu_seconds: float, wall_seconds: float) -> float:
    """Share of one core that a session keeps busy."""
    return cpu_seconds / wall_seconds if wall_seconds else 0.0


def phase_shares(seconds: DataFrame, *by: str) -> DataFrame:
    """seconds (by..., activity, seconds) with each activity's share of its group."""
    return seconds.withColumn("share", F.round(F.col("seconds") / F.sum("seconds").over(Window.partitionBy(*by)), 6))


def ingest_rate(writes: DataFrame, window: str, slide: str | None = None) -> DataFrame:
    """(window_start, written_bytes, mb_per_s) of writes (ts, n_bytes) in tumbling or sliding windows."""
    held = F.window("ts", window, slide) if slide else F.window("ts", window)
    out = writes.groupBy(held.alias("w")).agg(F.sum("n_bytes").cast("long").alias("written_bytes"))
    seconds = F.unix_timestamp("w.end") - F.unix_timestamp("w.start")
    return out.select(F.col("w.start").alias("window_start"), "written_bytes", F.round(F.col("written_bytes") / 1e6 / seconds, 9).alias("mb_per_s"))


def is_unique(distinct: DataFrame) -> bool:
    """Whether no hash is stored twice."""
    n, d = distinct.agg(F.count("*"), F.count_distinct("hash")).first()
    return n == d
