"""The chunk store: containers of distinct chunks, file stubs, reads, overwrites, and the background jobs.

A store is a folder of versions. A version is complete Parquet tables:

  containers/  container_id, generation, voffset, part, hash, len, stored_len, codec, payload   (T6)
  redirect/    container_id, generation, voffset, poffset                                   (T7)
  stubs/       file_id, seq, off, len, container_id, voffset, hash                          (T4, one row per reference)
  extents/     file_id, off, len, bytes, write_seq                                          (T8)
  files/       file_id, modified_at: which state of which file has been deduplicated

A version's folder is filled first and then named in `versions/`, a one-row table, so a reader sees
all of it or none; what a crash leaves behind is an unnamed folder. Stub references are rows, not one
array per file, so a file of any size is spread over tasks.

Containers lie in folders of BIN container numbers each, and a version lists these folders. Jobs that rewrite
containers replace the folders of the containers they touch; the others keep their files. `part` is the partition
that a chunk was deduplicated in ('' if there are none); `merge` applies a merge log of partitions to stubs and containers."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from chunkspark.operators import compress, dedup
from chunkspark.params import StoreConfig
from chunkspark.schema import EXTENTS
from chunkspark.session import discard, materialise

SCHEMAS = {
    "containers": "container_id int, generation int, voffset long, part string, hash binary, len int, stored_len int, codec string, payload binary",
    "redirect": "container_id int, generation int, voffset long, poffset long",
    "stubs": "file_id string, seq int, off long, len int, container_id int, voffset long, hash binary",
    "extents": EXTENTS,
    "files": "file_id string, modified_at timestamp",
}


#: Containers whose files share a folder, and how many containers or folders are named in a plan.
BIN, NAMED = 16, 5000


def _bin(path: str) -> str:
    return path.rpartition("/bin=")[2]


@dataclass
class Store:
    spark: SparkSession
    config: StoreConfig

    def _versions(self) -> DataFrame:
        return self.spark.read.schema("version int, tables map<string,array<string>>").parquet(f"{self.config.root}/versions")

    def tables(self) -> tuple[int, dict[str, list[str]]]:
        """The present version and the folders of its tables; version 0 has none."""
        try:
            r = self._versions().orderBy(F.desc("version")).first()
        except AnalysisException as e:
            if "PATH_NOT_FOUND" not in str(e):
                raise
            r = None
        return (r["version"], {k: list(v) for k, v in r["tables"].items()}) if r else (0, {})

    def table(self, name: str) -> DataFrame:
        paths = self.tables()[1].get(name)
        if paths:
            return self.spark.read.schema(SCHEMAS[name]).parquet(*paths)
        kinds = [c.split() for c in SCHEMAS[name].split(", ")]  # a filter that is known to be false, so that joins with an empty table leave the plan
        return self.spark.range(1).select(*[F.lit(None).cast(kind).alias(c) for c, kind in kinds]).filter(F.lit(False))

    def commit(self, add: dict[str, DataFrame] | None = None, put: dict[str, DataFrame] | None = None, bins: list[int] | None = None) -> int:
        """Write rows to add to tables and tables to put in place of old ones, then name the new version. bins: the only
        folders of containers that `put` replaces."""
        version, where = self.tables()
        version += 1
        for frames, keep in ((add or {}, True), (put or {}, False)):
            for name, frame in frames.items():
                path = f"{self.config.root}/data/v{version}/{name}"
                old = where.get(name, []) if keep else []
                rows = frame.select(*[c.split()[0] for c in SCHEMAS[name].split(", ")])
                if name == "containers":
                    rows.withColumn("bin", F.floor(F.col("container_id") / BIN)).sortWithinPartitions("bin", "container_id", "voffset").write.mode("overwrite").partitionBy("bin").parquet(path)
                    if not keep and bins is not None:
                        old = [p for p in where.get(name, []) if int(_bin(p)) not in bins]
                    where[name] = [*old, *self._folders(path)]
                else:
                    rows.write.mode("overwrite").parquet(path)
                    where[name] = [*old, path]
        row = self.spark.createDataFrame([(version, where)], "version int, tables map<string,array<string>>")
        row.coalesce(1).write.mode("append").parquet(f"{self.config.root}/versions")
        return version

    def _folders(self, path: str) -> list[str]:
        where = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        found = where.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).listStatus(where)
        return sorted(f"{path}/{f.getPath().getName()}" for f in found if f.getPath().getName().startswith("bin="))

    # -- filling ------------------------------------------------------------------------------------------

    def ingest(self, files: DataFrame, chunks: DataFrame) -> int:
        """Deduplicate chunks of files against each other and the store (within the column `partition`, if chunks have it), append the new ones, and put stubs in the
        place of the files. A file that was stored before gets its new stub, and its overwritten
        ranges are dropped, as `files` holds them by now."""
        if "partition" not in chunks.columns:
            chunks = chunks.withColumn("partition", F.lit(""))
        # Files are read, cut and hashed once: what follows uses this table of chunk metadata.
        chunks = materialise(chunks, "chunks")
        refs = materialise(dedup.references(dedup.ordered(chunks), "partition").withColumnRenamed("partition", "part"), "refs")
        discard(chunks)
        held = self.table("containers").select("part", "hash", "container_id", "voffset")
        new = refs.filter("is_new").join(held, ["part", "hash"], "left_anti").select("file_id", "off", "len", "part", "hash")
        base = held.agg(F.max("container_id")).first()[0] or 0
        placed = materialise(self._placed(compress.encode(compress.payloads(new, files), self.config.compress), base + 1), "placed")
        where = held.unionByName(placed.select("part", "hash", "container_id", "voffset"))
        stubs = refs.select("file_id", "seq", "off", "len", "part", "hash").join(where, ["part", "hash"])
        add = {"containers": placed.withColumn("generation", F.lit(0))}
        if "modified_at" in files.columns:
            add["files"] = files
        old = self.table("stubs")
        if old.isEmpty():
            version = self.commit(add | {"stubs": stubs})
            discard(refs)
            return version
        done = files.select("file_id").distinct()
        put = {"stubs": old.join(done, "file_id", "left_anti").unionByName(stubs, allowMissingColumns=True), "extents": self.table("extents").join(done, "file_id", "left_anti")}
        version = self.commit(add, put)
        discard(refs)
        return version

    def _placed(self, stored: DataFrame, base: int) -> DataFrame:
        """Container and offset of each chunk: a running sum of stored bytes inside shards. A shard is a slice
        of files, so chunks of a file stay in sequence and no window spans the whole store."""
        shards = max(1, int(self.spark.conf.get("spark.sql.shuffle.partitions")))
        shard = F.pmod(F.xxhash64("file_id"), F.lit(shards))
        order = Window.partitionBy("shard").orderBy("file_id", "off")
        run = stored.withColumn("shard", shard).withColumn("before", F.sum("stored_len").over(order) - F.col("stored_len"))
        run = run.withColumn("nth", F.floor(F.col("before") / self.config.container_bytes))
        first = F.min("before").over(Window.partitionBy("shard", "nth"))
        return run.withColumn("voffset", (F.col("before") - first).cast("long")).withColumn("container_id", (F.col("nth") * shards + F.col("shard") + base).cast("int")).drop("shard", "before", "nth")

    # -- reads and writes ---------------------------------------------------------------------------------

    def locate(self, refs: DataFrame) -> DataFrame:
        """refs (container_id, voffset, ...) with poffset, after any compaction."""
        moved = self.table("redirect").select("container_id", "voffset", F.col("poffset").alias("moved"))
        return refs.join(moved, ["container_id", "voffset"], "left").withColumn("poffset", F.coalesce("moved", "voffset")).drop("moved")

    def read_range(self, asked: DataFrame) -> DataFrame:
        """(file_id, from, size, content) for rows (file_id, from, size): chunk bytes, then overwritten ranges
        in order of writing. Only chunks that overlap a range are fetched."""
        asked = asked.select("file_id", F.col("from").cast("long").alias("from"), F.col("size").cast("long").alias("size"))
        end = F.col("from") + F.col("size")
        refs = self.table("stubs").join(asked, "file_id").filter((F.col("off") < end) & (F.col("off") + F.col("len") > F.col("from")))
        refs = materialise(refs.select("file_id", "from", "size", "off", "container_id", "voffset"), "wanted")
        pieces = refs.join(self._bodies(refs), ["container_id", "voffset"])
        over = self.table("extents").join(asked, "file_id").filter((F.col("off") < end) & (F.col("off") + F.col("len") > F.col("from")))
        every = pieces.select("file_id", "from", "size", "off", F.col("payload").alias("bytes"), F.lit(-1).cast("long").alias("write_seq")).unionByName(over.select("file_id", "from", "size", "off", "bytes", "write_seq"))

        def build(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            asked, out, top = None, bytearray(), 0

            def packed(done: list[tuple]) -> pa.RecordBatch:
                return pa.RecordBatch.from_arrays([pa.array([r[i] for r in done], k) for i, k in enumerate((pa.string(), pa.int64(), pa.int64(), pa.binary()))], ["file_id", "from", "size", "content"])

            for batch in batches:
                done = []
                for file_id, start, size, off, data in zip(*(c.to_pylist() for c in batch.columns[:5]), strict=True):
                    if asked != (file_id, start, size):
                        if asked is not None:
                            done.append((*asked, bytes(out[:top])))
                        asked, out, top = (file_id, start, size), bytearray(size), 0
                    a, b = max(start, off), min(start + size, off + len(data))
                    if a < b:
                        out[a - start : b - start] = data[a - off : b - off]
                        top = max(top, b - start)
                yield packed(done)
            if asked is not None:
                yield packed([(*asked, bytes(out[:top]))])

        # Pieces of a request are neighbours in a sorted partition, so one request's bytes and one batch are all that a task holds.
        pieces = every.repartition("file_id", "from", "size").sortWithinPartitions("file_id", "from", "size", "write_seq", "off")
        return pieces.mapInArrow(build, "file_id string, `from` long, size long, content binary")

    def _bodies(self, refs: DataFrame) -> DataFrame:
        """(container_id, voffset, payload) of the chunks that refs name, decoded. Only their containers are read, if a plan can
        name them: their folders are listed and their numbers reach the scan as a filter; only wanted chunks are decoded."""
        wanted = refs.select("container_id", "voffset").distinct()
        ids = [r[0] for r in wanted.select("container_id").distinct().limit(NAMED + 1).collect()]
        held = self.table("containers")
        paths = self.tables()[1].get("containers")
        if paths and len(ids) <= NAMED:
            bins = {i // BIN for i in ids}
            paths = [p for p in paths if int(_bin(p)) in bins]
            held = self.spark.read.schema(SCHEMAS["containers"]).parquet(*paths) if paths else held.limit(0)
            held = held.filter(F.col("container_id").isin(ids))
        found = held.select("container_id", "voffset", "codec", "payload").join(wanted, ["container_id", "voffset"])
        return compress.decode(found).select("container_id", "voffset", "payload")

    def materialize(self, file_ids: DataFrame | None = None) -> DataFrame:
        """(file_id, content) of whole files. A file is one output cell; ranges serve larger ones."""
        ends = self.table("stubs").select("file_id", (F.col("off") + F.col("len")).alias("end")).unionByName(self.table("extents").select("file_id", (F.col("off") + F.col("len")).alias("end")))
        asked = ends.groupBy("file_id").agg(F.max("end").alias("size")).withColumn("from", F.lit(0))
        if file_ids is not None:
            asked = asked.join(file_ids.select("file_id").distinct(), "file_id", "left_semi")
        return self.read_range(asked).select("file_id", "content")

    def write_range(self, writes: DataFrame) -> int:
        """Append overwritten ranges (file_id, off, bytes, write_seq); containers aren't touched."""
        more = writes.select("file_id", F.col("off").cast("long"), F.octet_length("bytes").cast("int").alias("len"), "bytes", F.col("write_seq").cast("long"))
        return self.commit({"extents": more})

    def dirty_blocks(self, block: int = 4096) -> DataFrame:
        """(file_id, bitmap_no, bitmap, n_dirty): blocks of each file that an overwrite touches."""
        hit = self.table("extents").select("file_id", F.explode(F.sequence(F.floor(F.col("off") / block), F.floor((F.col("off") + F.col("len") - 1) / block))).alias("block"))
        out = hit.groupBy("file_id", F.bitmap_bucket_number("block").alias("bitmap_no")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("block")).alias("bitmap"))
        return out.withColumn("n_dirty", F.bitmap_count("bitmap"))

    # -- background jobs ----------------------------------------------------------------------------------

    def covered(self) -> DataFrame:
        """(file_id, o, e): the union of each file's overwritten ranges, as disjoint runs."""
        order = Window.partitionBy("file_id").orderBy("off", "e")
        rows = self.table("extents").filter("len > 0").select("file_id", "off", (F.col("off") + F.col("len")).alias("e"))
        rows = rows.withColumn("reach", F.max("e").over(order.rowsBetween(Window.unboundedPreceding, -1)))
        rows = rows.withColumn("run", F.count_if(F.col("reach").isNull() | (F.col("off") > F.col("reach"))).over(order.rowsBetween(Window.unboundedPreceding, 0)))
        return rows.groupBy("file_id", "run").agg(F.min("off").alias("o"), F.max("e").alias("e")).drop("run")

    def needed(self) -> DataFrame:
        """(file_id, container_id, voffset): references that files still read. One whose whole range was overwritten, by one
        extent or by several, doesn't count. Each reference looks at the last run that begins no later than it, found by one
        window over references and runs, not by a join of ranges."""
        refs = self.table("stubs").select("file_id", "off", (F.col("off") + F.col("len")).alias("end"), "container_id", "voffset", F.lit(1).alias("kind"))
        none = F.lit(None)
        runs = self.covered().select("file_id", F.col("o").alias("off"), F.col("e").alias("end"), none.cast("int").alias("container_id"), none.cast("long").alias("voffset"), F.lit(0).alias("kind"))
        touched = refs.join(runs.select("file_id").distinct(), "file_id", "left_semi")
        order = Window.partitionBy("file_id").orderBy("off", "kind").rowsBetween(Window.unboundedPreceding, 0)
        both = touched.unionByName(runs).withColumn("upto", F.max(F.when(F.col("kind") == 0, F.col("end"))).over(order))
        needed = both.filter((F.col("kind") == 1) & (F.col("upto").isNull() | (F.col("upto") < F.col("end")))).select("file_id", "container_id", "voffset")
        return needed.unionByName(refs.join(runs.select("file_id").distinct(), "file_id", "left_anti").select("file_id", "container_id", "voffset"))

    def orphans(self) -> DataFrame:
        """(container_id, voffset, hash): chunks that no file needs."""
        needed = self.needed().select("container_id", "voffset").distinct()
        return self.table("containers").select("container_id", "voffset", "hash").join(needed, ["container_id", "voffset"], "left_anti")

    def liveness(self, dead: DataFrame | None = None) -> DataFrame:
        """(container_id, stored_bytes, live_bytes, live_ratio). dead: container_id, voffset; the orphans unless given."""
        dead = (self.orphans() if dead is None else dead).select("container_id", "voffset", F.lit(True).alias("dead"))
        held = self.table("containers").select("container_id", "voffset", "stored_len").join(dead, ["container_id", "voffset"], "left")
        out = held.groupBy("container_id").agg(F.sum("stored_len").alias("stored_bytes"), F.sum(F.when(F.col("dead").isNull(), F.col("stored_len")).otherwise(F.lit(0))).alias("live_bytes"))
        return out.withColumn("live_ratio", F.round(F.col("live_bytes") / F.col("stored_bytes"), 6))

    def _bins(self, containers: DataFrame) -> tuple[list[int], DataFrame]:
        """The folders of the named containers (bounded by the store's folders, which a version lists), and all rows in them."""
        bins = [int(r[0]) for r in containers.select(F.floor(F.col("container_id") / BIN)).distinct().collect()]
        paths = [p for p in self.tables()[1].get("containers", []) if int(_bin(p)) in set(bins)]
        return bins, self.spark.read.schema(SCHEMAS["containers"]).parquet(*paths) if paths else self.table("containers").limit(0)

    def _without(self, dead: DataFrame, least_ratio: float) -> tuple[dict[str, DataFrame], list[int]]:
        """Tables to put, and folders to replace, to rewrite containers whose live ratio is below least_ratio without their dead
        chunks, in a new generation. Chunk ids stay; a redirection row maps each to its place."""
        dead = materialise(dead.select("container_id", "voffset"), "dead")
        low = materialise(self.liveness(dead).filter(F.col("live_ratio") < least_ratio).select("container_id", F.lit(True).alias("low")), "low")
        bins, rows = self._bins(low)
        held = rows.join(F.broadcast(low) if len(bins) <= NAMED else low, "container_id", "left").join(dead.withColumn("dead", F.lit(True)), ["container_id", "voffset"], "left")
        held = held.filter(F.col("low").isNull() | F.col("dead").isNull()).withColumn("generation", F.col("generation") + F.when(F.col("low"), 1).otherwise(0))
        order = Window.partitionBy("container_id").orderBy("voffset")
        moved = held.filter("low").select("container_id", "generation", "voffset", (F.sum("stored_len").over(order) - F.col("stored_len")).cast("long").alias("poffset"))
        kept = self.table("redirect").join(low, "container_id", "left_anti")
        return {"containers": held.drop("low", "dead"), "redirect": kept.unionByName(moved)}, bins

    def compact(self) -> int:
        """Rewrite containers below the live ratio without their orphans."""
        put, bins = self._without(self.orphans(), self.config.min_live_ratio)
        return self.commit(put=put, bins=bins) if bins else self.tables()[0]

    def merge(self, log: DataFrame) -> int:
        """Apply a merge log of partitions (dup_partition, keep_partition, hash): stubs of chunks that go point at the copies that
        stay, and the containers that held them are written anew without them."""
        where = self.table("containers").select("part", "hash", "container_id", "voffset")
        gone = log.select(F.col("dup_partition").alias("part"), "hash", F.col("keep_partition").alias("keep")).join(where, ["part", "hash"])
        kept = where.select(F.col("part").alias("keep"), "hash", F.col("container_id").alias("keep_container"), F.col("voffset").alias("keep_voffset"))
        moved = materialise(gone.join(kept, ["keep", "hash"]).select("container_id", "voffset", "keep_container", "keep_voffset"), "moved")
        put, bins = self._without(moved, 1.0)
        stubs = self.table("stubs").join(moved, ["container_id", "voffset"], "left")
        stubs = stubs.withColumn("container_id", F.coalesce("keep_container", "container_id")).withColumn("voffset", F.coalesce("keep_voffset", "voffset"))
        return self.commit(put=put | {"stubs": stubs}, bins=bins) if bins else self.tables()[0]

    def scrub(self) -> DataFrame:
        """(kind, container_id, voffset, file_id): chunks whose bytes don't match their hash, references that are still read and have no
        chunk, and gaps between a file's references."""

        def test(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                bad = []
                for i in range(len(batch)):
                    try:
                        ok = hashlib.sha256(compress.unpack(batch.column(3)[i].as_py(), batch.column(4)[i].as_py())).digest() == batch.column(2)[i].as_py()
                    except Exception:  # bytes that don't even decode
                        ok = False
                    if not ok:
                        bad.append(i)
                take = pa.array(bad, pa.int64())
                yield pa.RecordBatch.from_arrays([batch.column(0).take(take), batch.column(1).take(take)], ["container_id", "voffset"])

        none = F.lit(None).cast("string").alias("file_id")
        bodies = self.table("containers")
        damaged = bodies.select("container_id", "voffset", "hash", "codec", "payload").mapInArrow(test, "container_id int, voffset long")
        dangling = self.needed().join(bodies.select("container_id", "voffset"), ["container_id", "voffset"], "left_anti")
        order = Window.partitionBy("file_id").orderBy("off")
        before = F.coalesce(F.lag(F.col("off") + F.col("len")).over(order), F.lit(0))
        gaps = self.table("stubs").select("file_id", "container_id", "voffset", (F.col("off") != before).alias("gap")).filter("gap")
        named = lambda df, kind, *c: df.select(F.lit(kind).alias("kind"), "container_id", "voffset", *c)
        return named(damaged, "damaged", none).unionByName(named(dangling, "dangling", "file_id")).unionByName(named(gaps, "gap", "file_id"))

    def repair(self, files: DataFrame, chunks: DataFrame) -> int:
        """Replace damaged chunks by the bytes of a file that still holds them. Returns how many were mended."""
        bad = self.scrub().filter("kind = 'damaged'").select("container_id", "voffset")
        lost = self.table("containers").join(bad, ["container_id", "voffset"]).select("hash", "part", "container_id", "generation", "voffset")
        source = chunks.join(lost.select("hash"), "hash").groupBy("hash").agg(F.min_by(F.struct("file_id", "off", "len"), dedup.place(F.col("file_id"), F.col("seq"))).alias("s"))
        found = compress.payloads(source.select("s.file_id", "s.off", "s.len", "hash"), files).filter(F.unhex(F.sha2("payload", 256)) == F.col("hash"))
        mended = materialise(compress.encode(found.select("hash", "len", "payload"), self.config.compress).join(lost, "hash"), "mended")
        n = mended.count()
        if n:
            bins, rows = self._bins(mended)
            fixed = mended.select(*[c.split()[0] for c in SCHEMAS["containers"].split(", ")])
            self.commit(put={"containers": rows.join(mended.select("container_id", "voffset"), ["container_id", "voffset"], "left_anti").unionByName(fixed)}, bins=bins)
        return n
