"""The engine's background jobs as functions over a store."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from chunkspark.operators import chunking, policy, reconcile
from chunkspark.operators.store import Store
from chunkspark.params import ChunkParams, JobConfig, PolicyConfig
from chunkspark.session import materialise


def throttle(spark: SparkSession, job: JobConfig) -> None:
    """Run this thread's jobs in the background pool, so a fair scheduler serves the primary workload first."""
    spark.sparkContext.setLocalProperty("spark.scheduler.pool", job.pool)


def post_process(store: Store, files: DataFrame, params: ChunkParams, rules: PolicyConfig, now: Column) -> int:
    """Deduplicate the files that qualify and aren't done in their present state. Content of others is never read by the chunker."""
    fit = policy.undone(policy.candidates(files, rules, now), store.table("files"))
    return store.tables()[0] if fit.select("file_id").isEmpty() else store.ingest(fit, chunking.regression(fit, params))


def rededup(store: Store, params: ChunkParams, types: DataFrame) -> int:
    """Deduplicate again the files that were overwritten, from chunk store and overwritten ranges. Other files
    keep their references. types: file_id, server, file_type."""
    dirty = store.table("extents").select("file_id").distinct()
    whole = materialise(store.materialize(dirty).join(types, "file_id"), "dirty")
    return store.ingest(whole, chunking.regression(whole, params))


def reconcile_store(store: Store) -> int:
    """Merge the partitions of a store: every distinct chunk stays once, in the first partition that holds it. Returns how many copies went."""
    held = store.table("containers").select(F.col("part").alias("partition"), "hash", F.lit(0).cast("long").alias("loc"), "len")
    log = materialise(reconcile.shuffle_group(held), "merge-log")
    n = log.count()
    if n:
        store.merge(log)
    return n


def run_cycle(store: Store, files: DataFrame, params: ChunkParams, rules: PolicyConfig, now: Column) -> DataFrame:
    """(job, result): one cycle of all jobs in their order."""
    out = [("post_process", post_process(store, files, params, rules, now))]
    out.append(("reconcile", reconcile_store(store)))
    out.append(("orphans", store.orphans().count()))
    out.append(("compact", store.compact()))
    out.append(("scrub", store.scrub().count()))
    return store.spark.createDataFrame(out, "job string, result long")


def progress(store: Store) -> DataFrame:
    """(version, files, references, chunks) of the present version."""
    version, _ = store.tables()
    stubs = store.table("stubs").agg(F.count_distinct("file_id").alias("files"), F.count("*").alias("references"))
    return stubs.crossJoin(store.table("containers").agg(F.count("*").alias("chunks"))).withColumn("version", F.lit(version))
