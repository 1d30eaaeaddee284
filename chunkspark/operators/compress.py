"""Chunk compression: per distinct chunk, kept raw where it doesn't pay."""

from __future__ import annotations

import time
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window, functions as F

from chunkspark.params import CompressConfig


def packer(config: CompressConfig):
    """bytes -> (codec, bytes) under a configuration."""
    if config.codec == "zlib":
        pack = lambda b: zlib.compress(b, config.level)
    elif config.codec == "zstd":
        import zstandard

        pack = zstandard.ZstdCompressor(level=config.level).compress
    else:
        return lambda b: ("raw", b)

    def run(b: bytes) -> tuple[str, bytes]:
        small = pack(b)
        return (config.codec, small) if len(small) < len(b) * (1 - config.min_gain) else ("raw", b)

    return run


def unpack(codec: str, data: bytes) -> bytes:
    if codec == "zlib":
        return zlib.decompress(data)
    if codec == "zstd":
        import zstandard

        return zstandard.ZstdDecompressor().decompress(data)
    return data


def encode(rows: DataFrame, config: CompressConfig, column: str = "payload", keep: bool = True, clock: bool = False) -> DataFrame:
    """rows with codec, stored_len and, if keep, the encoded bytes in place of the column's. One Arrow pass, no shuffle.
    clock: also pack_s, the seconds that a batch took, on its first row."""
    names = [c for c in rows.columns if c != column]
    rows = rows.select(*names, column)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pack = packer(config)
        for batch in batches:
            began = time.perf_counter()
            done = [("raw", None) if (v := x.as_py()) is None else pack(v) for x in batch.column(len(names))]
            cols = [batch.column(i) for i in range(len(names))]
            cols += [pa.array([d[0] for d in done], pa.string()), pa.array([None if d[1] is None else len(d[1]) for d in done], pa.int32())]
            heads = [*names, "codec", "stored_len"]
            if clock:
                cols.append(pa.array([time.perf_counter() - began] * min(1, len(done)) + [0.0] * (len(done) - 1), pa.float64()))
                heads.append("pack_s")
            if keep:
                cols.append(pa.array([d[1] for d in done], pa.binary()))
                heads.append(column)
            yield pa.RecordBatch.from_arrays(cols, heads)

    kinds = ", ".join(f"`{n}` {rows.schema[n].dataType.simpleString()}" for n in names)
    return rows.mapInArrow(run, f"{kinds}, codec string, stored_len int" + (", pack_s double" if clock else "") + (f", `{column}` binary" if keep else ""))


def decode(rows: DataFrame, column: str = "payload") -> DataFrame:
    """rows with the column's bytes decoded by their codec."""
    at, kind = rows.columns.index(column), rows.columns.index("codec")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw = [None if (v := x.as_py()) is None else unpack(k.as_py(), v) for x, k in zip(batch.column(at), batch.column(kind), strict=True)]
            yield batch.set_column(at, batch.schema.field(at), pa.array(raw, pa.binary()))

    return rows.mapInArrow(run, rows.schema)


def payloads(refs: DataFrame, files: DataFrame) -> DataFrame:
    """refs (file_id, off, len, ...) with payload, the bytes they name. refs are grouped by file before the
    join, so a file's content meets one row; only files with a reference are needed."""
    extra = [c for c in refs.columns if c != "file_id"]
    lists = refs.groupBy("file_id").agg(F.collect_list(F.struct(*extra)).alias("refs"))
    held = files.select("file_id", "content").join(lists, "file_id").select("file_id", "content", F.explode("refs").alias("r"))
    return held.select("file_id", *[F.col(f"r.{c}").alias(c) for c in extra], F.substring("content", (F.col("r.off") + 1).cast("int"), F.col("r.len")).alias("payload"))


def skew(stored: DataFrame, tiles: int = 10) -> DataFrame:
    """(tile, chunks, saved_bytes, cum_share): distinct chunks in tiles by saved bytes, most saving first.
    stored: len, stored_len. Tiles are cut at quantiles of the gain, so no single task sorts all chunks."""
    gain = stored.select((F.col("len") - F.col("stored_len")).cast("long").alias("gain"))
    marks = F.percentile_approx("gain", F.array(*[F.lit(1 - i / tiles) for i in range(1, tiles)]), 10_000)
    edges = gain.agg(marks.alias("edges"))
    at = gain.crossJoin(F.broadcast(edges)).select("gain", (F.size(F.filter("edges", lambda e: e >= F.col("gain"))) + 1).alias("tile"))
    by = at.groupBy("tile").agg(F.count("*").alias("chunks"), F.sum("gain").alias("saved_bytes"))
    whole = Window.partitionBy(F.lit(0))
    return by.withColumn("cum_share", F.round(F.sum("saved_bytes").over(whole.orderBy("tile")) / F.greatest(F.sum("saved_bytes").over(whole), F.lit(1)), 6))
