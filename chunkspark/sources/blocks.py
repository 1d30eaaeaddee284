"""Large files as ranged blocks: a data source that reads (path, offset, length) pieces in parallel, each with the
bytes before it that fingerprints need and the bytes after it that a chunk may run into.

    spark.dataSource.register(BlockSource)
    spark.read.format("file_blocks").option("path", dir).option("block_bytes", 134217728)
         .option("lead", 47).option("tail", 131072).load()

Bytes around a block are read again by the next one (at most lead + tail per block) but never shuffled."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow.fs as pafs
from pyspark.sql import DataFrame, functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from chunkspark.schema import BLOCKS


class _Block(InputPartition):
    def __init__(self, path: str, size: int, number: int):
        self.path, self.size, self.number = path, size, number


class _Reader(DataSourceReader):
    def __init__(self, options: dict[str, str]):
        self.path = options["path"]
        self.block = int(options.get("block_bytes", 128 << 20))
        self.lead, self.tail = int(options.get("lead", 47)), int(options.get("tail", 131072))
        self.server, self.kind = options.get("server", ""), options.get("file_type", "")

    def _open(self) -> tuple[pafs.FileSystem, str]:
        return pafs.FileSystem.from_uri(self.path if "://" in self.path else f"file://{self.path}")

    def partitions(self) -> list[InputPartition]:
        fs, base = self._open()
        found = fs.get_file_info(pafs.FileSelector(base, recursive=True))
        return [_Block(f.path, f.size, k) for f in sorted(found, key=lambda f: f.path) if f.type == pafs.FileType.File for k in range(max(1, -(-f.size // self.block)))]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        fs, _ = self._open()
        at = partition.number * self.block
        begin = max(0, at - self.lead)
        with fs.open_input_file(partition.path) as f:
            data = f.read_at(min(partition.size, at + self.block + self.tail) - begin, begin)
        own = data[at - begin : at - begin + self.block]
        yield partition.path, self.server, self.kind, partition.size, partition.number, at, own, data[: at - begin], data[at - begin + self.block :]


class BlockSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "file_blocks"

    def schema(self) -> str:
        return BLOCKS

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options)


def split(files: DataFrame, block: int, lead: int, tail: int) -> DataFrame:
    """Blocks of files that are already rows, in Catalyst expressions."""
    n = F.octet_length("content")
    cut = files.filter(n > 0).select("file_id", "server", "file_type", "content", F.posexplode(F.sequence(F.lit(0), n - 1, F.lit(block))).alias("block_no", "at"))
    return cut.select(
        "file_id", "server", "file_type", n.cast("long").alias("n_bytes"), "block_no", F.col("at").cast("long").alias("block_off"),
        F.substring("content", F.col("at") + 1, F.lit(block)).alias("bytes"),
        F.substring("content", F.greatest(F.col("at") - lead, F.lit(0)) + 1, F.least(F.col("at"), F.lit(lead))).alias("lead"),
        F.substring("content", F.col("at") + block + 1, F.lit(tail)).alias("tail"),
    )


def binary_files(spark, path: str, server: str = "", file_type: str = "") -> DataFrame:
    """Whole files of a folder as T1 rows (each fits in one cell). Spark's source leaves empty files out."""
    raw = spark.read.format("binaryFile").option("recursiveFileLookup", "true").load(path)
    return raw.select(F.col("path").alias("file_id"), F.lit(server).alias("server"), F.lit(file_type).alias("file_type"), "path", F.col("modificationTime").alias("modified_at"), "content", F.col("length").alias("n_bytes"))
