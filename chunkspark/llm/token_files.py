"""Token-ID output in independent zstandard frames with a trailing seek table.

A file is a row of zstandard frames, each holding the ids of whole consecutive documents as little-endian
32-bit integers, then a skippable frame with the document index and one with the seek table of the
public seekable format: per frame its compressed size, its size and a checksum (the low 32 bits of its
content's xxh64). A reader takes the last bytes, then decompresses only the frames of the documents it wants.

Documents are range-partitioned by id and each task writes the files of its range, in ascending order,
to the shared folder: under a name of its own first, then renamed, so an attempt that is lost or
repeated leaves no half file under a final name. Only one small row per file comes to the driver.

Defined cases: null reads as the empty text (the end id alone); a null id sorts first; rows that repeat an id
are ordered by their text; extra columns are ignored; an empty table gives no rows."""

from __future__ import annotations

import json
import os
import struct
import uuid
import zlib
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
import xxhash
import zstandard
from pyspark.sql import DataFrame, functions as F

from chunkspark.llm.words import FOLD, kept, pieces, span_hashes, spans
from chunkspark.session import materialise, shared_dir

#: Fixed values of the seekable zstandard format.
SKIPPABLE, INDEX, SEEKABLE = 0x184D2A5E, 0x184D2A50, 0x8F92EAB1
FRAME_BYTES = 1 << 20
_CACHE = 250_000


_BREAKS = np.ones(256, bool)
_BREAKS[[0x20, 0x0A]] = False
_MARK = np.zeros(256, bool)
_MARK[list(b",.!?*%$#&|;:)")] = True
_LETTER = np.zeros(256, bool)
_LETTER[0x61:0x7B] = True


#: The rules of a tokenizer whose tokens end at blanks, line feeds, and between a letter and a mark.
RULES = {
    "normalizer": {"type": "Sequence", "normalizers": [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": "\\s+"}, "content": " "}, {"type": "Lowercase"}]},
    "pre_tokenizer": {
        "type": "Sequence",
        "pretokenizers": [
            {"type": "Split", "pattern": {"Regex": "'s|'t|'re|'ve|'m|'ll|'d|[\\p{L}]+|[\\p{N}]|[^\\s\\p{L}\\p{N}]+"}, "behavior": "Removed", "invert": True},
            {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True, "use_regex": False},
        ],
    },
    "added": ["<|startoftext|>", "<|endoftext|>"],
    "cut": (None, None),
}


def rules(path: str) -> dict:
    """What a tokenizer's file says of RULES."""
    with open(path, encoding="utf-8") as f:
        held = json.load(f)
    return {"normalizer": held["normalizer"], "pre_tokenizer": held["pre_tokenizer"], "added": [t["content"] for t in held["added_tokens"]], "cut": (held["truncation"], held["padding"])}


class Encoder:
    """Ids of texts by a tokenizer that lower-cases and whose tokens never cross a blank, a line feed, or the border
    between an ASCII letter and a mark other than the apostrophe.

    Texts are cut at these places, lower-cased as to ASCII, and the pieces told apart by 64-bit hashes. The ids of known
    pieces lie in one flat array, from which numpy puts texts together; what is new goes through the
    tokenizer, once per worker while the cache has room, else once per call.

    The tokenizer's file is compared with the rules that this relies on (RULES); one with other rules is given whole texts."""

    def __init__(self, path: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # one task, one core
        from tokenizers import Tokenizer

        self._tokenizer, self._slots = Tokenizer.from_file(path), {}
        self.pieced = rules(path) == RULES
        self._places, self._sizes, self._flat, self._used = np.zeros(1 << 16, np.int64), np.zeros(1 << 16, np.int64), np.zeros(1 << 18, np.uint32), 0

    def _learn(self, hashes: list[int], texts: list[str]) -> None:
        found = []
        for i in range(0, len(texts), 2000):
            found += [e.ids for e in self._tokenizer.encode_batch_fast(texts[i : i + 2000], add_special_tokens=False)]
        sizes = np.fromiter(map(len, found), np.int64, len(found))
        flat = np.fromiter(chain.from_iterable(found), np.uint32, int(sizes.sum()))
        n, m = len(self._slots), len(found)
        if n + m > len(self._places):
            grow = max(2 * len(self._places), n + m)
            self._places, self._sizes = np.resize(self._places, grow), np.resize(self._sizes, grow)
        if self._used + len(flat) > len(self._flat):
            self._flat = np.resize(self._flat, max(2 * len(self._flat), self._used + len(flat)))
        self._places[n : n + m] = self._used + np.cumsum(sizes) - sizes
        self._sizes[n : n + m] = sizes
        self._flat[self._used : self._used + len(flat)] = flat
        self._used += len(flat)
        self._slots.update(zip(hashes, range(n, n + m), strict=True))

    @staticmethod
    def _cut(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Start and end of each piece: runs between breaks, with up to four trailing marks cut off after a letter."""
        starts, ends = spans(data, offsets, _BREAKS)
        stem = ends.copy()
        for _ in range(4):
            more = (stem > starts + 1) & _MARK[data[np.maximum(stem - 1, 0)]]
            stem -= more
        cut = (stem < ends) & _LETTER[data[np.maximum(stem - 1, 0)]]
        at = np.arange(len(starts)) + np.cumsum(cut) - cut
        s, e = np.empty(len(starts) + int(cut.sum()), np.int64), np.empty(len(starts) + int(cut.sum()), np.int64)
        s[at], e[at] = starts, np.where(cut, stem, ends)
        s[at[cut] + 1], e[at[cut] + 1] = stem[cut], ends[cut]
        return s, e

    def __call__(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all documents of a batch, and the place of each document's first one (one entry more)."""
        if not self.pieced:
            raw = data.tobytes()
            texts = [raw[a:b].decode("utf-8", "surrogatepass") for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True)]
            found = [np.array(e.ids, np.uint32) for e in self._tokenizer.encode_batch_fast(texts, add_special_tokens=False)]
            return np.concatenate([np.zeros(0, np.uint32), *found]), np.cumsum([0, *map(len, found)])
        data = FOLD[data]
        starts, ends = self._cut(data, offsets)
        hashes = span_hashes(data, starts, ends)
        keys, at, inverse = np.unique(hashes, return_index=True, return_inverse=True)
        slots, used, names = self._slots, self._used, keys.tolist()
        slot = list(map(slots.get, names))
        new = [i for i, k in enumerate(slot) if k is None]
        if new:
            raw, where = data.tobytes(), at[new]
            self._learn([names[i] for i in new], [raw[a:b].decode("utf-8", "surrogatepass") for a, b in zip(starts[where].tolist(), ends[where].tolist(), strict=True)])
            for i in new:
                slot[i] = slots[names[i]]
        slot = np.array(slot, np.int64)[inverse]
        sizes = self._sizes[slot]
        upto = np.cumsum(sizes)
        total = int(upto[-1]) if len(upto) else 0
        ids = self._flat[np.repeat(self._places[slot] - (upto - sizes), sizes) + np.arange(total)]
        if new and len(slots) > _CACHE:  # no more room: forget what this batch brought
            self._used = used
            for i in new:
                del slots[names[i]]
        return ids, np.concatenate([[0], upto])[np.searchsorted(starts, offsets)]


def encoder(path: str) -> Encoder:
    """One encoder per worker process; its caches outlive a task, until another operator needs the memory."""
    return kept(("encoder", path), lambda: Encoder(path))


class FrameWriter:
    """Bytes of one file, built document by document."""

    def __init__(self, put, level: int = 3):
        self._put, self._zstd = put, zstandard.ZstdCompressor(level=level, write_checksum=True, write_content_size=True)
        self._parts, self._size, self._frames, self._docs = [], 0, [], []

    def add(self, doc_id: int | None, ids: np.ndarray) -> None:
        self._docs.append((doc_id, len(self._frames), self._size, len(ids)))
        self._parts.append(ids.astype("<u4").tobytes())
        self._size += 4 * len(ids)
        if self._size >= FRAME_BYTES:
            self._flush()

    def _flush(self) -> None:
        if self._parts:
            whole = b"".join(self._parts)
            packed = self._zstd.compress(whole)
            self._put(packed)
            self._frames.append((len(packed), len(whole), xxhash.xxh64_intdigest(whole) & 0xFFFFFFFF))
            self._parts, self._size = [], 0

    def close(self) -> tuple[int, int]:
        """(documents, ids) written."""
        self._flush()
        index = self._zstd.compress(json.dumps(self._docs).encode())
        self._put(struct.pack("<II", INDEX, len(index)) + index)
        table = b"".join(struct.pack("<III", *f) for f in self._frames)
        foot = struct.pack("<IBI", len(self._frames), 0x80, SEEKABLE)
        self._put(struct.pack("<II", SKIPPABLE, len(table) + len(foot)) + table + foot)
        return len(self._docs), sum(d[3] for d in self._docs)


class FrameReader:
    """Random access to one file. at(start, size) gives bytes; size is the file's."""

    def __init__(self, at, size: int):
        self._at = at
        n, flags, magic = struct.unpack("<IBI", at(size - 9, 9))
        if magic != SEEKABLE or not flags & 0x80:
            raise ValueError("no seek table")
        start = size - 9 - 12 * n
        self.frames = list(struct.iter_unpack("<III", at(start, 12 * n))) if n else []
        self.places = np.concatenate([[0], np.cumsum([f[0] for f in self.frames])]).astype(int)
        head, length = struct.unpack("<II", at(int(self.places[-1]), 8))
        if head != INDEX:
            raise ValueError("no document index")
        self.docs = json.loads(zstandard.ZstdDecompressor().decompress(at(int(self.places[-1]) + 8, length)))
        self._last = (-1, b"")

    def frame(self, k: int) -> bytes:
        if self._last[0] != k:
            packed, size, check = self.frames[k]
            whole = zstandard.ZstdDecompressor().decompress(self._at(int(self.places[k]), packed), max_output_size=size)
            if len(whole) != size or xxhash.xxh64_intdigest(whole) & 0xFFFFFFFF != check:
                raise ValueError(f"frame {k} is damaged")
            self._last = (k, whole)
        return self._last[1]

    def ids(self, i: int) -> np.ndarray:
        _, k, offset, n = self.docs[i]
        return np.frombuffer(self.frame(k), "<u4", n, offset) if n else np.zeros(0, "<u4")


def _opened(path: str) -> tuple[pafs.FileSystem, str]:
    return pafs.FileSystem.from_uri(path if "://" in path or path.startswith("file:") else f"file://{path}")


def write(docs: DataFrame, tokenizer_file: str, folder: str, end_id: int = 2) -> DataFrame:
    """Write all docs and return (path, n_docs, n_ids, start) per file, in order of ids."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    keys = [F.col("doc_id").asc_nulls_first(), F.col("tie"), F.col("text")]
    rows = rows.withColumn("tie", F.xxhash64("text"))
    rows = rows.repartitionByRange(*keys[:2]).sortWithinPartitions(*keys).select("doc_id", "text", F.spark_partition_id().alias("part"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoder(tokenizer_file)
        fs, base = _opened(folder)
        fs.create_dir(base, recursive=True)
        part, sink, writer, draft = None, None, None, f"{base}/.{uuid.uuid4().hex}"
        for batch in batches:
            for row, data, offsets in pieces(batch.column(1)):
                if writer is None:
                    part = batch.column(2)[0].as_py()
                    sink = fs.open_output_stream(draft)
                    writer = FrameWriter(sink.write)
                ids, first = encode(data, offsets)
                for k, doc_id in enumerate(batch.column(0).slice(row, len(offsets) - 1).to_pylist()):
                    writer.add(doc_id, np.append(ids[first[k] : first[k + 1]], np.uint32(end_id)))
        if writer is not None:
            n_docs, n_ids = writer.close()
            sink.close()
            path = f"{base}/ids-{part:06d}-{uuid.uuid4().hex}.zst"
            fs.move(draft, path)
            yield pa.RecordBatch.from_pydict({"part": [part], "name": [path.rpartition("/")[2]], "n_docs": [n_docs], "n_ids": [n_ids]}, pa.schema([("part", pa.int64()), ("name", pa.string()), ("n_docs", pa.int64()), ("n_ids", pa.int64())]))

    done = materialise(rows.mapInArrow(run, "part long, name string, n_docs long, n_ids long"), "files").orderBy("part").collect()
    out, start = [], 0
    for r in done:
        out.append((f"{folder}/{r['name']}", r["n_docs"], r["n_ids"], start))
        start += r["n_ids"]
    return docs.sparkSession.createDataFrame(out, "path string, n_docs long, n_ids long, start long")


def read(files: DataFrame) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32) per document, read back from the files."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for path, start in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                fs, name = _opened(path)
                with fs.open_input_file(name) as f:

                    def at(place: int, size: int, f=f) -> bytes:
                        return f.read_at(size, place)

                    held = FrameReader(at, f.size())
                    rows = []
                    for i, (doc_id, _, _, n) in enumerate(held.docs):
                        rows.append((doc_id, start, n, zlib.crc32(held.ids(i).tobytes())))
                        start += n
                        if len(rows) == 8192:
                            yield _batch(rows)
                            rows = []
                    if rows:
                        yield _batch(rows)

    n = max(1, files.count())
    return files.select("path", "start").repartition(n, "path").mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows, strict=True)], ["doc_id", "start", "n_tokens", "ids_crc32"])


def folder_for(docs: DataFrame) -> str:
    """A new folder for files in the folder that driver and executors share."""
    base = shared_dir(docs.sparkSession)
    return f"{base if '://' in base or base.startswith('file:') else 'file://' + base}/ids-{uuid.uuid4().hex}".replace("file:/", "file:///", 1).replace("file://///", "file:///")
