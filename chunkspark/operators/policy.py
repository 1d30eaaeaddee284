"""Which files qualify for deduplication, and what the primary workload does with them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window, functions as F

from chunkspark.params import PolicyConfig


def candidates(files: DataFrame, policy: PolicyConfig, now: Column) -> DataFrame:
    """Files that are old enough and pass the other criteria. Plain filters, so they reach the scan; put them
    before any Python node."""
    keep = F.col("modified_at") <= now - F.expr(f"INTERVAL {policy.min_age}")
    if policy.include_types:
        keep &= F.col("file_type").isin(*policy.include_types)
    if policy.exclude_types:
        keep &= ~F.col("file_type").eqNullSafe(F.lit(None)) & ~F.col("file_type").isin(*policy.exclude_types)
    if policy.min_bytes:
        keep &= F.col("n_bytes") >= policy.min_bytes
    for pattern in policy.path_excludes:
        keep &= ~F.coalesce(F.col("path").rlike(pattern), F.lit(False))
    return files.filter(keep)


def undone(files: DataFrame, done: DataFrame) -> DataFrame:
    """Files that weren't done at their present modification time. done: file_id, modified_at."""
    done = done.select(F.col("file_id").alias("done_id"), F.col("modified_at").alias("done_at"))
    return files.join(done, (F.col("file_id") == F.col("done_id")) & F.col("modified_at").eqNullSafe(F.col("done_at")), "left_anti")


def read_write(accesses: DataFrame) -> DataFrame:
    """(reads, writes, reads_per_write)."""
    out = accesses.agg(F.count_if(F.col("op") == "read").alias("reads"), F.count_if(F.col("op") == "write").alias("writes"))
    return out.withColumn("reads_per_write", F.round(F.try_divide(F.col("reads"), F.col("writes")), 6))


def access_age(accesses: DataFrame, hours: int = 24) -> DataFrame:
    """(age_hours, reads, cum_share): reads by the age of the file, from its first event on, in buckets of `hours`."""
    born = accesses.groupBy("file_no").agg(F.min("ts").alias("born"))
    age = (F.floor((F.unix_timestamp("ts") - F.unix_timestamp("born")) / (3600 * hours)) * hours).cast("long")
    by = accesses.filter("op = 'read'").join(born, "file_no").groupBy(age.alias("age_hours")).agg(F.count("*").alias("reads"))
    whole = Window.partitionBy(F.lit(0))
    return by.withColumn("cum_share", F.round(F.sum("reads").over(whole.orderBy("age_hours")) / F.sum("reads").over(whole), 6))


def sessions(accesses: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """(file_no, session_start, events): bursts of access to a file, apart by at least the gap."""
    out = accesses.groupBy("file_no", F.session_window("ts", gap).alias("s")).agg(F.count("*").alias("events"))
    return out.select("file_no", F.col("s.start").alias("session_start"), "events")


def last_write_before(accesses: DataFrame) -> DataFrame:
    """(event_id, file_no, ts, written_at) of reads: an as-of join of reads with the file's latest earlier write,
    as one window over the union of both."""
    order = Window.partitionBy("file_no").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    seen = accesses.withColumn("written_at", F.last(F.when(F.col("op") == "write", F.col("ts")), ignorenulls=True).over(order))
    return seen.filter("op = 'read'").select("event_id", "file_no", "ts", "written_at")
