"""Chunking operators: files in, chunk metadata out.

files: file_id, server, file_type, content (BINARY) and whatever else; chunks: T3 of chunkspark.schema.
Fingerprint, cut walk and hash run in one Arrow pass per batch, so content crosses to Python once and
only about 100 bytes per chunk come back; there is no shuffle. A null or empty content has no chunks."""

from __future__ import annotations

import hashlib
import time
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, functions as F

from chunkspark.functions import cutwalk
from chunkspark.functions.fingerprint import levels, rabin
from chunkspark.params import ChunkParams
from chunkspark.schema import ARROW_CHUNKS, CHUNKS

_PIECE = 8 << 20


def _pieces(column: pa.Array) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(first row, bytes, offsets) of runs of rows with about _PIECE bytes."""
    column = column.cast(pa.large_binary()).fill_null(b"")
    n = len(column)
    if not n:
        return
    _, offs, data = column.buffers()
    offsets = np.frombuffer(offs, np.int64, n + 1, column.offset * 8)
    whole = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    row = 0
    while row < n:
        last = min(n, max(row + 1, int(np.searchsorted(offsets, offsets[row] + _PIECE, "right")) - 1))
        yield row, whole[offsets[row] : offsets[last]], offsets[row : last + 1] - offsets[row]
        row = last


def cuts_of(data: np.ndarray, offsets: np.ndarray, params: ChunkParams) -> Iterator[list[cutwalk.Cut]]:
    """Cuts of each file in a run of files, fingerprinted together."""
    at, level = levels(rabin(data, params.window, params.degree), params)
    at = at + params.window  # a candidate allows a cut after its window
    for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True):
        i, j = np.searchsorted(at, (a + params.window, b + 1))
        yield cutwalk.indexed(b - a, at[i:j] - a, level[i:j], params)


def chunk_bytes(content: bytes | None, params: ChunkParams) -> list[cutwalk.Cut]:
    data = np.frombuffer(content or b"", np.uint8)
    return next(cuts_of(data, np.array([0, len(data)]), params))


def content_defined(files: DataFrame, params: ChunkParams, clock: bool = False) -> DataFrame:
    """Chunks by content; params decide whether limits, relaxing or a backup pattern apply. clock: also cut_s and hash_s, the seconds
    that a piece of files took, on the piece's first chunk."""
    rows = files.select("file_id", "server", "file_type", "content")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row, data, offsets in _pieces(batch.column(3)):
                raw = data.tobytes()
                index, cols = [], ([], [], [], [], [], [])
                began, hashing = time.perf_counter(), 0.0
                for k, cuts in enumerate(cuts_of(data, offsets, params)):
                    cut_at = time.perf_counter()
                    base = int(offsets[k])
                    for seq, (off, size, kind, level) in enumerate(cuts):
                        index.append(row + k)
                        for c, v in zip(cols, (seq, off, size, hashlib.sha256(raw[base + off : base + off + size]).digest(), kind, level), strict=True):
                            c.append(v)
                    hashing += time.perf_counter() - cut_at
                spent = time.perf_counter() - began - hashing
                who = [batch.column(i).take(pa.array(index, pa.int64())) for i in range(3)]
                done = pa.RecordBatch.from_arrays([*who, *(pa.array(c, f.type) for c, f in zip(cols, list(ARROW_CHUNKS)[3:], strict=True))], schema=ARROW_CHUNKS)
                if clock:
                    for name, s in (("cut_s", spent), ("hash_s", hashing)):
                        done = done.append_column(name, pa.array([s] * min(1, len(index)) + [0.0] * (len(index) - 1), pa.float64()))
                yield done

    return rows.mapInArrow(run, CHUNKS + (", cut_s double, hash_s double" if clock else ""))


def regression(files: DataFrame, params: ChunkParams) -> DataFrame:
    """Relax the pattern by up to params.levels bits before forcing a cut."""
    return content_defined(files, params.but(backup=None))


def basic(files: DataFrame, params: ChunkParams) -> DataFrame:
    """Minimum and maximum size enforced without relaxing."""
    return content_defined(files, params.basic)


def unbounded(files: DataFrame, params: ChunkParams) -> DataFrame:
    """The boundary rule alone, without size limits."""
    return content_defined(files, params.basic.but(smin=0, smax=None))


def two_divisor(files: DataFrame, params: ChunkParams, backup_bits: int = 1) -> DataFrame:
    """One backup pattern, shorter by backup_bits, whose last match is used at the maximum size."""
    return content_defined(files, params.but(levels=0, backup=backup_bits))


def fixed(files: DataFrame, size: int) -> DataFrame:
    """Chunks of a fixed size, in Catalyst expressions alone."""
    if size < 1:
        raise ValueError("size: must be positive")
    n = F.octet_length("content")
    cut = files.filter(n > 0).select("file_id", "server", "file_type", "content", F.posexplode(F.sequence(F.lit(0), n - 1, F.lit(size))).alias("seq", "at"))
    return cut.select(
        "file_id", "server", "file_type", "seq", F.col("at").cast("long").alias("off"),
        F.least(F.lit(size), n - F.col("at")).cast("int").alias("len"),
        F.unhex(F.sha2(F.substring("content", F.col("at") + 1, F.lit(size)), 256)).alias("hash"),
        F.when(n - F.col("at") > size, F.lit("fixed")).otherwise(F.lit("eof")).alias("cut_kind"), F.lit(-1).alias("level"),
    )


def whole_file(files: DataFrame) -> DataFrame:
    """One chunk per non-empty file."""
    n = F.octet_length("content")
    return files.filter(n > 0).select(
        "file_id", "server", "file_type", F.lit(0).alias("seq"), F.lit(0).cast("long").alias("off"), n.cast("int").alias("len"),
        F.unhex(F.sha2("content", 256)).alias("hash"), F.lit("eof").alias("cut_kind"), F.lit(-1).alias("level"),
    )


def _matches(data: np.ndarray, offsets: np.ndarray, params: ChunkParams) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(position, level, row) of every match whose window lies within one row."""
    at, level = levels(rabin(data, params.window, params.degree), params)
    at = at + params.window
    owner = np.searchsorted(offsets, at - 1, "right") - 1
    inside = at - offsets[owner] >= params.window
    return at[inside], level[inside], owner[inside]


def candidates(files: DataFrame, params: ChunkParams) -> DataFrame:
    """(file_id, pos, level): every place where the pattern or a relaxed suffix matches."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row, data, offsets in _pieces(batch.column(1)):
                at, level, owner = _matches(data, offsets, params)
                yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(owner + row)), pa.array(at - offsets[owner], pa.int64()), pa.array(level, pa.int32())], ["file_id", "pos", "level"])

    return files.select("file_id", "content").mapInArrow(run, "file_id string, pos long, level int")


_WALKED = "file_id string, server string, file_type string, seq int, off long, len int, cut_kind string, level int"
_ARROW_WALKED = pa.schema([("file_id", pa.string()), ("server", pa.string()), ("file_type", pa.string()), ("seq", pa.int32()), ("off", pa.int64()), ("len", pa.int32()), ("cut_kind", pa.string()), ("level", pa.int32())])


def blocked(blocks: DataFrame, params: ChunkParams) -> DataFrame:
    """Chunks of files that come in blocks: file_id, server, file_type, n_bytes, block_no, block_off, bytes,
    lead (the window - 1 bytes before) and tail (the smax bytes after).

    Blocks are fingerprinted in parallel. Only candidates (one per 2^(bits - levels) bytes) are shuffled by file and sorted;
    the walk takes them in order with constant memory, however large the file. The block that holds a chunk's start then
    hashes it from its own bytes and tail, so content is never shuffled when the cut lists are small enough to broadcast."""
    if params.smax is None:
        raise ValueError("smax: blocked chunking needs a maximum size")
    who = ["file_id", "server", "file_type"]
    lead = F.coalesce("lead", F.lit(b""))
    rows = blocks.select(*who, "n_bytes", (F.col("block_off") - F.octet_length(lead)).alias("base"), F.concat(lead, F.coalesce("bytes", F.lit(b""))).alias("bytes"))

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            base = batch.column(4).to_numpy(zero_copy_only=False)
            for row, data, offsets in _pieces(batch.column(5)):
                at, level, owner = _matches(data, offsets, params)
                rows = np.arange(row, row + len(offsets) - 1)  # each block also has a row of level -1, which carries the file's size even where nothing matches
                take = pa.array(np.concatenate([rows, owner + row]))
                pos = np.concatenate([np.zeros(len(rows), np.int64), at - offsets[owner] + base[owner + row]])
                yield pa.RecordBatch.from_arrays(
                    [*(batch.column(c).take(take) for c in range(4)), pa.array(pos, pa.int64()), pa.array(np.concatenate([np.full(len(rows), -1), level]), pa.int32())],
                    [*who, "n_bytes", "pos", "level"],
                )

    found = rows.mapInArrow(find, "file_id string, server string, file_type string, n_bytes long, pos long, level int")

    def walk(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, walker, seq = (), None, 0

        def done(cuts: list[cutwalk.Cut]) -> list[tuple]:
            nonlocal seq
            seq += len(cuts)
            return [(*own, seq - len(cuts) + i, *c) for i, c in enumerate(cuts)]

        def packed(out: list[tuple]) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], f.type) for i, f in enumerate(_ARROW_WALKED)], schema=_ARROW_WALKED)

        for batch in batches:
            out: list[tuple] = []
            runs = pc.run_end_encode(batch.column(0))
            begin = 0
            for file_id, end in zip(runs.values.to_pylist(), runs.run_ends.to_pylist(), strict=True):
                if walker is None or own[0] != file_id:
                    if walker is not None:
                        out += done(walker.finish())
                    own, seq = (file_id, batch.column(1)[begin].as_py(), batch.column(2)[begin].as_py()), 0
                    walker = cutwalk.Walk(batch.column(3)[begin].as_py(), params)
                pos, level = (batch.column(c).slice(begin, end - begin).to_numpy(zero_copy_only=False) for c in (4, 5))
                real = level >= 0
                out += done(walker.feed(zip(pos[real].tolist(), level[real].tolist(), strict=True)))
                begin = end
            yield packed(out)
        if walker is not None:
            yield packed(done(walker.finish()))

    walked = found.repartition("file_id").sortWithinPartitions("file_id", "pos").mapInArrow(walk, _WALKED)
    # All blocks but a file's last have one size, so a chunk's block follows from its offset: no join of cuts with blocks by
    # range. A second block's offset tells the size without a look at the bytes; where no file has one, every chunk is in block 0.
    size = blocks.filter("block_no > 0").agg(F.max(F.expr("block_off div block_no"))).first()[0] or 1 << 62
    placed = walked.withColumn("block_no", F.expr(f"cast(off div {size}L as int)"))
    lists = placed.groupBy("file_id", "block_no").agg(F.collect_list(F.struct("seq", "off", "len", "cut_kind", "level")).alias("cuts"))
    held = blocks.select("file_id", "server", "file_type", "block_no", "block_off", F.concat("bytes", F.coalesce("tail", F.lit(b""))).alias("all")).join(lists, ["file_id", "block_no"])
    each = held.select("file_id", "server", "file_type", "block_off", "all", F.explode("cuts").alias("c"))
    return each.select(
        "file_id", "server", "file_type", "c.seq", "c.off", "c.len",
        F.unhex(F.sha2(F.substring("all", (F.col("c.off") - F.col("block_off") + 1).cast("int"), F.col("c.len")), 256)).alias("hash"),
        "c.cut_kind", "c.level",
    )


def next_cuts(found: DataFrame, params: ChunkParams) -> DataFrame:
    """(file_id, start, cut, cut_kind): for every candidate start and the file's start the cut that would
    follow, by range frames over candidates alone. A cross-check of the walk in Catalyst expressions."""
    from pyspark.sql import Window

    start = found.select("file_id").distinct().select("file_id", F.lit(0).cast("long").alias("pos"), F.lit(99).alias("level"))
    low = max(params.smin, 1)
    ahead = Window.partitionBy("file_id").orderBy("pos").rangeBetween(low, params.smax)
    relaxed = F.when(F.col("level").between(1, params.levels), F.lit(params.levels + 1 - F.col("level")).cast("long") * F.lit(1 << 40) + F.col("pos"))
    rows = found.unionByName(start).withColumn("full", F.min(F.when(F.col("level") == 0, F.col("pos"))).over(ahead)).withColumn("weak", F.max(relaxed).over(ahead))
    return rows.select(
        "file_id", F.col("pos").alias("start"),
        F.coalesce("full", F.col("weak") % F.lit(1 << 40), F.col("pos") + params.smax).alias("cut"),
        F.when(F.col("full").isNotNull(), F.lit("full")).when(F.col("weak").isNotNull(), F.lit("relaxed")).otherwise(F.lit("forced")).alias("cut_kind"),
    )
