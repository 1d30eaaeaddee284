"""Second phase: deduplication across partitions.

Input is phase one's result: partition, hash, loc, len (one row per partition and hash). Partitions have an
order (by name); the copy in the earliest of them stays. Each strategy returns the same merge log, one
row per copy that goes: dup_partition, dup_loc, keep_partition, keep_loc, hash, len."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window, functions as F

from chunkspark.operators import dedup, partitioning
from chunkspark.params import ReconcileConfig
from chunkspark.session import materialise

LOG = ["dup_partition", "dup_loc", "keep_partition", "keep_loc", "hash", "len"]


def pair(first: DataFrame, second: DataFrame, hint: str = "shuffle_hash") -> DataFrame:
    """Merge log of two partitions: hash the first, scan the second."""
    kept = first.select("hash", F.col("partition").alias("keep_partition"), F.col("loc").alias("keep_loc"))
    gone = second.select("hash", F.col("partition").alias("dup_partition"), F.col("loc").alias("dup_loc"), "len")
    return gone.join(kept.hint(hint), "hash").select(*LOG)


def shuffle_group(distinct: DataFrame, *scope: str) -> DataFrame:
    """All partitions in one shuffle: the first partition of each hash keeps it. A hash has at most one row
    per partition, and the minimum is combined before the shuffle. scope: columns within which partitions are reconciled."""
    kept = distinct.groupBy(*scope, "hash").agg(F.min("partition").alias("keep_partition"), F.count("*").alias("n")).filter("n > 1").drop("n")
    gone = distinct.join(kept, [*scope, "hash"])
    home = gone.filter("partition = keep_partition").select(*scope, "hash", F.col("loc").alias("keep_loc"))
    return gone.filter("partition <> keep_partition").join(home, [*scope, "hash"]).select(F.col("partition").alias("dup_partition"), F.col("loc").alias("dup_loc"), "keep_partition", "keep_loc", "hash", "len")


@dataclass(frozen=True)
class Cost:
    """What one iterative run did."""

    passes: int
    scanned: int
    log_entries: int


def groups(sizes: list[tuple[str, int]], config: ReconcileConfig) -> list[list[str]]:
    """Partitions taken per pass: `group` of them, or as many as the memory limit holds."""
    out: list[list[str]] = []
    load = 0
    for name, n in sorted(sizes):
        full = len(out[-1]) >= config.group if out and config.ram_limit is None else (load + n) * config.entry_bytes > (config.ram_limit or 0)
        if not out or full:
            out.append([])
            load = 0
        out[-1].append(name)
        load += n
    return out


def iterative(distinct: DataFrame, config: ReconcileConfig) -> tuple[DataFrame, Cost]:
    """Grow the reconciled set group by group: index the group, scan what is reconciled, log the merges.
    Each pass is written, so lineage stays short and a lost executor repeats one pass only."""
    hint = "merge" if config.strategy == "sort_merge" else "shuffle_hash"
    sizes = [(r["partition"], r["n"]) for r in distinct.groupBy("partition").agg(F.count("*").alias("n")).collect()]
    done: DataFrame | None = None
    logs: list[DataFrame] = []
    passes = scanned = 0
    for names in groups(sizes, config):
        group = distinct.filter(F.col("partition").isin(names))
        inner = shuffle_group(group)
        own = group.join(inner.select("hash", F.col("dup_partition").alias("partition")), ["hash", "partition"], "left_anti")
        log = inner
        if done is not None:
            scanned += done.count()
            # The group is the indexed (hashed) side; what is reconciled streams past it.
            kept = done.select("hash", F.col("partition").alias("keep_partition"), F.col("loc").alias("keep_loc"))
            side = group.select("hash", F.col("partition").alias("dup_partition"), F.col("loc").alias("dup_loc"), "len").hint(hint)
            across = kept.join(side, "hash").select(*LOG)
            log = inner.join(across.select("hash").distinct(), "hash", "left_anti").select(*LOG).unionByName(across)
            own = own.join(kept.select("hash"), "hash", "left_anti")
        log = materialise(log.select(*LOG), "merge-log")
        own = materialise(own.select(*distinct.columns), "reconciled")
        logs.append(log)
        done = own if done is None else done.unionByName(own)
        passes += 1
    out = logs[0]
    for log in logs[1:]:
        out = out.unionByName(log)
    return out, Cost(passes, scanned, out.count())


def reconcile(distinct: DataFrame, config: ReconcileConfig | None = None) -> DataFrame:
    """The merge log of all partitions by the configured strategy."""
    config = config or ReconcileConfig()
    return shuffle_group(distinct) if config.strategy == "shuffle_group" else iterative(distinct, config)[0]


def selective(distinct: DataFrame, keep: list[str]) -> DataFrame:
    """Reconcile only the named partitions."""
    return shuffle_group(distinct.filter(F.col("partition").isin(keep)))


def alike(distinct: DataFrame, k: int, least: float) -> DataFrame:
    """(a, b, likeness): pairs of partitions whose bottom-k sketches estimate a Jaccard similarity of at
    least `least`: candidates for selective reconciliation. One row of k hashes per partition."""
    held = partitioning.sketch(distinct, k, "partition")
    a, b = held.select(F.col("partition").alias("a"), F.col("sketch").alias("sa")), held.select(F.col("partition").alias("b"), F.col("sketch").alias("sb"))
    posted = a.select("a", "sa", F.explode("sa").alias("h")).join(b.select("b", "sb", F.explode("sb").alias("h")), "h").filter("a < b").select("a", "b", "sa", "sb").dropDuplicates(["a", "b"])
    least_k = F.slice(F.array_sort(F.array_union("sa", "sb")), 1, k)
    return posted.withColumn("likeness", F.round(F.size(F.array_intersect(least_k, F.array_intersect("sa", "sb"))) / F.size(least_k), 6)).filter(F.col("likeness") >= least).select("a", "b", "likeness")


def gain_estimate(distinct: DataFrame, one_in: int) -> DataFrame:
    """(stored_bytes, gain_bytes): what full reconciliation would free, from one in `one_in` hashes."""
    some = distinct.filter(dedup.sampled(F.col("hash"), one_in))
    by = some.groupBy("hash").agg(F.count("*").alias("n"), F.first("len").cast("long").alias("len"))
    return by.agg((F.sum(F.col("len") * F.col("n")) * one_in).alias("stored_bytes"), (F.sum(F.col("len") * (F.col("n") - 1)) * one_in).alias("gain_bytes"))


def choose(distinct: DataFrame, one_in: int = 64, least_gain: float = 0.01) -> str:
    """'full' if the estimated gain is worth a pass now, else 'deferred'."""
    r = gain_estimate(distinct, one_in).first()
    return "full" if (r["gain_bytes"] or 0) > least_gain * (r["stored_bytes"] or 1) else "deferred"


def temporary_level(distinct: DataFrame) -> DataFrame:
    """The merge log that makes each permanent partition whole again: its temporary partitions are reconciled with each other,
    permanent ones never. distinct: phase one with perm and state (partitioning.hybrid)."""
    return shuffle_group(distinct.filter(F.col("state") == partitioning.TEMPORARY), "perm")


def survivors(distinct: DataFrame, log: DataFrame) -> DataFrame:
    """What is stored after the merge log is applied."""
    return distinct.join(log.select(F.col("dup_partition").alias("partition"), "hash"), ["partition", "hash"], "left_anti")


def deferred(distinct: DataFrame, first: list[str]) -> tuple[DataFrame, DataFrame]:
    """Reconcile `first` now and everything at an idle time later: (log now, log later). Together they are
    as good as one full run."""
    now = selective(distinct, first)
    later = shuffle_group(survivors(distinct, now))
    return now, later
