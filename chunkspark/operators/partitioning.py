"""Partitions of the deduplication scope, and plans that keep each partition's index within a memory limit."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window, functions as F

from chunkspark.operators import dedup
from chunkspark.params import PartitionPlan
from chunkspark.session import materialise

#: States of a planned partition: it stays as it is, or it is merged with the others of its permanent partition.
PERMANENT, TEMPORARY = "permanent", "temporary"
#: Rows of a plan are broadcast up to this many, else joined by shuffle.
BROADCAST_ROWS = 100_000


def by_column(chunks: DataFrame, column: str) -> DataFrame:
    """One partition per value (server or file type)."""
    return chunks.withColumn("partition", F.coalesce(F.col(column).cast("string"), F.lit("")))


def by_time(chunks: DataFrame, files: DataFrame, days: int = 7) -> DataFrame:
    """One partition per bucket of days of the file's modification time. files: file_id, modified_at."""
    bucket = F.floor(F.unix_timestamp("modified_at") / F.lit(86400 * days)).cast("string")
    return chunks.join(files.select("file_id", bucket.alias("partition")), "file_id")


def by_path(chunks: DataFrame, files: DataFrame, depth: int) -> DataFrame:
    """One partition per leading path of `depth` parts. files: file_id, path."""
    return chunks.join(files.select("file_id", F.substring_index("path", "/", depth).alias("partition")), "file_id")


def by_similarity(chunks: DataFrame, buckets: int) -> DataFrame:
    """Files with the same least chunk hash meet in one of `buckets` partitions: similar files share it with a
    chance equal to their similarity."""
    least = chunks.groupBy("file_id").agg(F.min("hash").alias("least"))
    at = F.pmod(F.conv(F.hex(F.substring("least", 1, 4)), 16, 10).cast("long"), F.lit(buckets)).cast("string")
    return chunks.join(least.select("file_id", at.alias("partition")), "file_id")


def sketch(chunks: DataFrame, k: int, *by: str) -> DataFrame:
    """(by..., sketch): the k least distinct hashes of each group. They are ranked within salted slices of a group
    first, so a group of any size leaves at most k rows per slice for its last step."""
    once = chunks.select(*by, "hash").distinct().withColumn("salt", F.pmod(F.xxhash64("hash"), F.lit(64)))
    least = lambda df, *keys: df.withColumn("r", F.row_number().over(Window.partitionBy(*keys).orderBy("hash"))).filter(F.col("r") <= k)
    return least(least(once, *by, "salt"), *by).groupBy(*by).agg(F.sort_array(F.collect_list("hash")).alias("sketch"))


@dataclass(frozen=True)
class Bin:
    """One planned partition: a key, and a range of leading hash values if the key is split."""

    perm: str
    temp: str
    part: int
    parts: int
    partition: str
    n_chunks: int
    state: str = PERMANENT


def stats(chunks: DataFrame, plan: PartitionPlan) -> DataFrame:
    """(perm, temp, n_chunks): distinct chunks per key; one row per key."""
    temp = F.coalesce(F.col(plan.temp).cast("string"), F.lit("")) if plan.temp else F.lit("")
    keyed = chunks.select(F.coalesce(F.col(plan.perm).cast("string"), F.lit("")).alias("perm"), temp.alias("temp"), "hash")
    return keyed.groupBy("perm", "temp").agg(F.count_distinct("hash").alias("n_chunks"))


def pack(rows: list[tuple[str, str, int]], plan: PartitionPlan) -> list[Bin]:
    """Bins for (perm, temp, n_chunks) rows.

    With a count: keys go, largest first, to the lightest of `count` bins. With a limit: a server
    within it is one partition; a larger one is split by its temporary keys, packed greedily, and a key
    that is too large by itself is split into ranges of hashes, so no partition exceeds the limit."""
    out: list[Bin] = []
    if plan.count is not None:
        load = [0] * plan.count
        for perm, temp, n in sorted(rows, key=lambda r: (-r[2], r[0], r[1])):
            i = load.index(min(load))
            load[i] += n
            out.append(Bin(perm, temp, 0, 1, str(i), n))
        return out
    most = plan.ram_limit // plan.entry_bytes
    by: dict[str, list[tuple[str, int]]] = {}
    for perm, temp, n in rows:
        by.setdefault(perm, []).append((temp, n))
    for perm in sorted(by):
        own = sorted(by[perm], key=lambda r: (-r[1], r[0]))
        if sum(n for _, n in own) <= most:
            out += [Bin(perm, t, 0, 1, f"{perm}/0", n) for t, n in own]
            continue
        free: list[int] = []
        for temp, n in own:
            # Hash ranges hold n/parts chunks on average; a sixth more room covers their spread.
            parts = 1 if n <= most else -(-n * 7 // (most * 6))
            if parts > 1:
                out += [Bin(perm, temp, k, parts, f"{perm}/{temp}/{k}", -(-n // parts), TEMPORARY) for k in range(parts)]
                continue
            i = next((i for i, room in enumerate(free) if room >= n), None)
            if i is None:
                free.append(most)
                i = len(free) - 1
            free[i] -= n
            out.append(Bin(perm, temp, 0, 1, f"{perm}/{i}", n, TEMPORARY))
    return out


def planned(chunks: DataFrame, plan: PartitionPlan) -> DataFrame:
    """(perm, temp, part, parts, partition, n_chunks, state). Only one row per key comes to the driver."""
    bins = pack([(r["perm"], r["temp"], r["n_chunks"]) for r in stats(chunks, plan).collect()], plan)
    rows = [(b.perm, b.temp, b.part, b.parts, b.partition, b.n_chunks, b.state) for b in bins]
    return chunks.sparkSession.createDataFrame(rows, "perm string, temp string, part int, parts int, partition string, n_chunks long, state string")


def assign(chunks: DataFrame, plan: PartitionPlan, bins: DataFrame | None = None, named: bool = False) -> DataFrame:
    """chunks with the column partition, and if named with the permanent partition's name and the state."""
    bins = planned(chunks, plan) if bins is None else bins
    temp = F.coalesce(F.col(plan.temp).cast("string"), F.lit("")) if plan.temp else F.lit("")
    keyed = chunks.withColumn("perm", F.coalesce(F.col(plan.perm).cast("string"), F.lit(""))).withColumn("temp", temp)
    lead = F.conv(F.hex(F.substring("hash", 1, 4)), 16, 10).cast("long")
    small = bins.select("perm", "temp", "part", "parts", "partition", *(["state"] if named else []))
    small = F.broadcast(small) if bins.count() <= BROADCAST_ROWS else small
    return keyed.join(small, ["perm", "temp"]).filter((F.col("parts") == 1) | (F.floor(lead * F.col("parts") / F.lit(1 << 32)) == F.col("part"))).drop("temp", "part", "parts", *([] if named else ["perm"]))


def within(chunks: DataFrame) -> DataFrame:
    """First phase: distinct chunks of each partition (partition, hash, loc, len, copies)."""
    return dedup.unique(chunks, "partition")


def hybrid(chunks: DataFrame, plan: PartitionPlan) -> DataFrame:
    """(perm, state, partition, hash, loc, len, copies): phase one under a plan of two levels. A permanent partition whose index
    exceeds the memory limit works in temporary ones, each within the limit; `reconcile.temporary_level` merges these."""
    return dedup.unique(assign(chunks, plan, materialise(planned(chunks, plan), "plan"), True), "perm", "state", "partition")


def index_memory(distinct: DataFrame, entry_bytes: int) -> DataFrame:
    """(partition, entries, index_bytes) of phase one's result."""
    return distinct.groupBy("partition").agg(F.count("*").alias("entries")).withColumn("index_bytes", F.col("entries") * entry_bytes)


def loss(chunks: DataFrame) -> DataFrame:
    """(partitions, global_savings, within_savings, loss): what scoping to the column partition costs."""
    whole = dedup.savings(chunks).select("total_bytes", F.col("unique_bytes").alias("g"))
    parts = dedup.savings(chunks, "partition").agg(F.count("*").alias("partitions"), F.sum("unique_bytes").alias("w"))
    share = lambda c: F.round(1 - F.col(c) / F.col("total_bytes"), 6)
    return whole.crossJoin(parts).select("partitions", share("g").alias("global_savings"), share("w").alias("within_savings"), F.round((F.col("w") - F.col("g")) / F.col("total_bytes"), 6).alias("loss"))


def shared_between(chunks: DataFrame) -> DataFrame:
    """(s1, s2, shared_hashes, shared_bytes) for pairs of servers that hold a common chunk. A hash pairs the
    servers that hold it, not its copies; server pairs are bounded by the number of servers squared."""
    once = chunks.select("server", "hash", "len").dropDuplicates(["server", "hash"])
    held = once.groupBy("hash").agg(F.sort_array(F.collect_set("server")).alias("on"), F.first("len").cast("long").alias("len")).filter(F.size("on") > 1)
    first = held.select("on", "len", F.posexplode("on").alias("i", "s1"))
    pairs = first.select("s1", "len", F.explode(F.slice("on", F.col("i") + 2, F.size("on"))).alias("s2"))
    return pairs.groupBy("s1", "s2").agg(F.count("*").alias("shared_hashes"), F.sum("len").alias("shared_bytes"))


def cross_gain(chunks: DataFrame) -> DataFrame:
    """(server, unique_bytes, elsewhere_bytes, gain): the share of a server's distinct bytes that another server holds too."""
    once = chunks.groupBy("server", "hash").agg(F.first("len").cast("long").alias("len"))
    on = once.groupBy("hash").agg(F.count("*").alias("n_servers"))
    return (
        once.join(on, "hash")
        .groupBy("server")
        .agg(F.sum("len").alias("unique_bytes"), F.sum(F.when(F.col("n_servers") > 1, F.col("len")).otherwise(F.lit(0))).alias("elsewhere_bytes"))
        .withColumn("gain", F.round(F.col("elsewhere_bytes") / F.col("unique_bytes"), 6))
    )
