"""Exact set-based deduplication of chunk metadata, and the measures on it.

A chunk's place is one LONG, so the occurrence that is kept is a minimum over longs: partial hash
aggregation, one shuffle of about 60 bytes per distinct chunk and task, and a hash that occurs in a
third of all chunks is combined before the shuffle. Places are hashes, which only tell copies apart, unless
`ordered` has numbered them by file and offset: then the first occurrence is the one that stays."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window, functions as F

from chunkspark.session import materialise

#: Bits of a place that count the chunks of one file.
SEQ_BITS = 28


def place(file_id: Column, seq: Column) -> Column:
    """A 64-bit name of a chunk's place. It only has to tell the copies of one chunk apart."""
    return F.xxhash64(file_id, seq)


def ordered(chunks: DataFrame) -> DataFrame:
    """chunks with `loc`, a dense place: files are numbered by file_id, chunks within them by seq. Only the distinct file ids are
    sorted, in ranges; a range's count is all that its successors need to know."""
    ids = chunks.select("file_id").distinct().repartitionByRange("file_id").select("file_id", F.spark_partition_id().alias("part"))
    ids = materialise(ids, "file-ids")
    every = Window.partitionBy(F.lit(0)).orderBy("part")  # one row per range
    sizes = ids.groupBy("part").agg(F.count("*").alias("n")).withColumn("before", F.sum("n").over(every) - F.col("n")).drop("n")
    nth = F.row_number().over(Window.partitionBy("part").orderBy("file_id"))
    numbered = ids.withColumn("nth", nth).join(F.broadcast(sizes), "part").select("file_id", (F.col("before") + F.col("nth")).alias("file_no"))
    return chunks.join(numbered, "file_id").withColumn("loc", F.shiftleft("file_no", SEQ_BITS) + F.col("seq")).drop("file_no")


def _located(chunks: DataFrame) -> DataFrame:
    return chunks if "loc" in chunks.columns else chunks.withColumn("loc", place(F.col("file_id"), F.col("seq")))


def unique(chunks: DataFrame, *scope: str) -> DataFrame:
    """(scope..., hash, loc, len, copies): one row per distinct chunk within the scope columns."""
    return (
        _located(chunks)
        .groupBy(*scope, "hash")
        .agg(F.min("loc").alias("loc"), F.first("len").alias("len"), F.count("*").alias("copies"))
    )


def references(chunks: DataFrame, *scope: str) -> DataFrame:
    """Each chunk with the place that holds its bytes (keep_loc) and whether that is its own (is_new)."""
    own = _located(chunks)
    first = own.groupBy(*scope, "hash").agg(F.min("loc").alias("keep_loc"))
    return own.join(first, [*scope, "hash"]).withColumn("is_new", F.col("loc") == F.col("keep_loc"))


def savings(chunks: DataFrame, *by: str) -> DataFrame:
    """(by..., total_bytes, unique_bytes, n_chunks, n_unique, savings): share of bytes that deduplication
    saves within each group."""
    once = chunks.groupBy(*by, "hash").agg(F.first("len").cast("long").alias("len"), F.count("*").alias("copies"))
    out = once.groupBy(*by).agg(
        F.coalesce(F.sum(F.col("len") * F.col("copies")), F.lit(0)).cast("long").alias("total_bytes"),
        F.coalesce(F.sum("len"), F.lit(0)).cast("long").alias("unique_bytes"),
        F.coalesce(F.sum("copies"), F.lit(0)).cast("long").alias("n_chunks"),
        F.count("*").alias("n_unique"),
    )
    return out.withColumn("savings", F.round(1 - F.try_divide(F.col("unique_bytes"), F.col("total_bytes")), 6))


def copy_histogram(chunks: DataFrame) -> DataFrame:
    """(copies, n_hashes, bytes, share): how many distinct chunks occur how often, and their share of all occurrences."""
    held = unique(chunks).groupBy("copies").agg(F.count("*").alias("n_hashes"), F.sum(F.col("len").cast("long") * F.col("copies")).alias("bytes"))
    return held.withColumn("share", F.round(F.col("copies") * F.col("n_hashes") / F.sum(F.col("copies") * F.col("n_hashes")).over(Window.partitionBy(F.lit(0))), 6))


def top_copied(chunks: DataFrame, k: int) -> DataFrame:
    """The k most repeated chunks; equal counts in order of hash."""
    return unique(chunks).select(F.lower(F.hex("hash")).alias("hash"), "copies", "len").orderBy(F.desc("copies"), "hash").limit(k)


def sampled(hash_: Column, one_in: int) -> Column:
    """Whether a chunk's hash is in the sample: the number that its first 4 bytes make is divisible by one_in."""
    return F.conv(F.hex(F.substring(hash_, 1, 4)), 16, 10).cast("long") % one_in == 0


def savings_sampled(chunks: DataFrame, one_in: int) -> DataFrame:
    """Savings estimated from one in `one_in` hashes. A sample by hash keeps all copies of what it keeps,
    which a sample of rows doesn't."""
    return savings(chunks.filter(sampled(F.col("hash"), one_in)))


def unique_estimate(chunks: DataFrame, *by: str) -> DataFrame:
    """(by..., n_chunks, n_unique_estimate) from a sketch of each group."""
    return chunks.groupBy(*by).agg(F.count("*").alias("n_chunks"), F.hll_sketch_estimate(F.hll_sketch_agg("hash", F.lit(14))).alias("n_unique_estimate"))
