"""Benchmark decontamination by winnowing.

Texts and items are lower-cased word sequences. Of each 5 consecutive hashes of 6-word grams the least is kept
(the rightmost among equals), on both sides by the same rule, so every shared run of 10 words shares a
kept hash. Kept hashes of documents are joined with those of the items. A hit is extended word by word to the
10-word windows around it: these are looked up by hash among the items' windows, a position at a time, so a text
that repeats one word costs no more than any other. An item of fewer than 10 words is one window, looked up whole.

Up to `max_index_bytes` of item text, the items' hashes are one sorted index that goes to every executor and the
join is a look-up in the scan of the documents. A larger benchmark stays distributed: its kept hashes are joined
with those of the documents, and the windows of the documents so found with the items' windows; nothing of it comes
to the driver, and texts don't move.

Defined cases: null texts have no words, and items without words or with a null id are ignored;
repeated item ids count once; repeated documents are reported once each; extra columns are ignored; an
empty benchmark hits nothing; empty documents give no rows."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window, functions as F

from chunkspark.llm.words import ALNUM, gram_hashes, pieces, start_task, word_hashes
from chunkspark.session import materialise

WINDOW, GRAM = 10, 6
SPAN = WINDOW - GRAM + 1
#: Text of items whose index every executor holds.
MAX_INDEX_BYTES = 32 << 20
_U = np.uint64


def winnow(grams: np.ndarray, owner: np.ndarray) -> np.ndarray:
    """Positions of the kept grams. owner: the document of each gram, -1 where the gram crosses documents."""
    if len(grams) < SPAN:
        return np.zeros(0, np.int64)
    wide = np.lib.stride_tricks.sliding_window_view(grams, SPAN)
    whole = (owner[: len(wide)] == owner[SPAN - 1 :]) & (owner[: len(wide)] >= 0) & (owner[SPAN - 1 :] >= 0)
    at = np.flatnonzero(whole)
    kept = np.zeros(len(grams), bool)
    for i in range(0, len(at), 1 << 16):
        part = at[i : i + (1 << 16)]
        kept[part + SPAN - 1 - np.argmin(wide[part][:, ::-1], axis=1)] = True
    return np.flatnonzero(kept)


def _owners(first: np.ndarray, n: int) -> np.ndarray:
    """For each n-gram start the document it lies in, -1 if it crosses documents."""
    words = int(first[-1])
    owner = np.repeat(np.arange(len(first) - 1), np.diff(first))
    m = max(0, words - n + 1)
    return np.where(owner[:m] == owner[n - 1 : n - 1 + m], owner[:m], -1)


@dataclass(frozen=True)
class Table:
    """Windows of one length, sorted, and the items (by number) that hold each: items[first[i] : first[i + 1]]."""

    windows: np.ndarray
    first: np.ndarray
    items: np.ndarray

    def find(self, hashes: np.ndarray) -> np.ndarray:
        """The number of each window, -1 if it is none."""
        if not len(self.windows):
            return np.full(len(hashes), -1)
        at = np.minimum(np.searchsorted(self.windows, hashes), len(self.windows) - 1)
        return np.where(self.windows[at] == hashes, at, -1)


def _table(windows: np.ndarray, items: np.ndarray) -> Table:
    pairs = np.unique(np.rec.fromarrays([windows, items], names="w,i")) if len(windows) else np.rec.fromarrays([windows, items], names="w,i")
    own, first = np.unique(pairs["w"], return_index=True)
    return Table(own, np.append(first, len(pairs)), pairs["i"].astype(np.int32))


@dataclass(frozen=True)
class Index:
    """Item ids, kept grams, and windows by length: 10 words, or the whole of a shorter item."""

    ids: tuple[str, ...]
    kept: np.ndarray
    tables: dict[int, Table]


def _windows(hashes: np.ndarray, first: np.ndarray) -> Iterator[tuple[int, int, np.ndarray]]:
    """(item, length, windows) of each item that has words."""
    for k in range(len(first) - 1):
        own = hashes[first[k] : first[k + 1]]
        if len(own):
            n = min(WINDOW, len(own))
            yield k, n, gram_hashes(own, n)


def index(items: list[tuple[str, str]]) -> Index:
    kept, windows, owners = [], {}, {}
    for i in range(0, len(items), 1000):
        base = i
        for _, data, offsets in pieces(pa.array([t for _, t in items[i : i + 1000]], pa.string())):
            hashes, _, _, first = word_hashes(data, offsets, ALNUM)
            kept.append(_kept(hashes, first)[0])
            for k, n, own in _windows(hashes, first):
                windows.setdefault(n, []).append(own)
                owners.setdefault(n, []).append(np.full(len(own), base + k))
            base += len(offsets) - 1
    tables = {n: _table(np.concatenate(windows[n]), np.concatenate(owners[n])) for n in sorted(windows)}
    return Index(tuple(k for k, _ in items), np.unique(np.concatenate([np.zeros(0, _U), *kept])), tables)


def _kept(hashes: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Kept grams of a run of documents, and where they begin."""
    grams = gram_hashes(hashes, GRAM)
    at = winnow(grams, _owners(first, GRAM))
    return grams[at], at


def _around(at: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Starts of the 10-word windows, each within one document, that hold one of the grams that begin at `at`."""
    near = np.unique((at[:, None] - np.arange(SPAN)).ravel())
    near = near[(near >= 0) & (near + WINDOW <= int(first[-1]))]
    owner = np.searchsorted(first, near, "right")
    return near[owner == np.searchsorted(first, near + WINDOW - 1, "right")]


def hits(ix: Index, hashes: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, dict[int, set[int]]]:
    """Which words are hit, and for each document with a hit its items (by number)."""
    mark = np.zeros(len(hashes) + 1, np.int64)
    found: dict[int, set[int]] = {}
    for n, table in ix.tables.items():
        if len(hashes) < n:
            continue
        if n == WINDOW:
            grams, at = _kept(hashes, first)
            at = at[np.isin(grams, ix.kept)]
            if not len(at):
                continue
            at = _around(at, first)
            own = gram_hashes(hashes, n)[at]
        else:
            at = np.flatnonzero(_owners(first, n) >= 0)
            own = gram_hashes(hashes, n)[at]
        slot = table.find(own)
        at, slot = at[slot >= 0], slot[slot >= 0]
        np.add.at(mark, at, 1)
        np.add.at(mark, at + n, -1)
        owner = np.searchsorted(first, at, "right") - 1
        for d, k in np.unique(np.stack([owner, slot], axis=1), axis=0).tolist():
            found.setdefault(d, set()).update(table.items[table.first[k] : table.first[k + 1]].tolist())
    return np.cumsum(mark[:-1]) > 0, found


def _spans(hit: np.ndarray) -> list[tuple[int, int]]:
    """Runs of hit words."""
    edges = np.flatnonzero(np.diff(np.concatenate([[False], hit, [False]]).astype(np.int8)))
    return list(zip(edges[::2].tolist(), edges[1::2].tolist(), strict=True))


_SPANS = "array<struct<begin:long,end:long>>"


def _looked_up(docs: DataFrame, ix: Index, kind: str) -> DataFrame:
    shared = docs.sparkSession.sparkContext.broadcast(ix)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        start_task()
        span = pa.list_(pa.struct([("begin", pa.int64()), ("end", pa.int64())]))
        ix = shared.value
        for batch in batches:
            for row, data, offsets in pieces(batch.column(1)):
                hashes, _, _, first = word_hashes(data, offsets, ALNUM)
                hit, found = hits(ix, hashes, first)
                n = len(offsets) - 1
                spans = [_spans(hit[first[d] : first[d + 1]]) if d in found else [] for d in range(n)]
                items = [sorted({ix.ids[j] for j in found.get(d, ())}) for d in range(n)]
                yield pa.RecordBatch.from_arrays(
                    [
                        batch.column(0).slice(row, n),
                        pa.array(np.diff(first), pa.int64()),
                        pa.array([[{"begin": a, "end": b} for a, b in own] for own in spans], span),
                        pa.array(items, pa.list_(pa.string())),
                    ],
                    ["doc_id", "n_words", "spans", "items"],
                )

    return docs.select("doc_id", F.col("text").cast("string")).mapInArrow(run, f"doc_id {kind}, n_words long, spans {_SPANS}, items array<string>")


def _items(benchmark: DataFrame) -> DataFrame:
    return benchmark.select(F.col("item_id").cast("string").alias("id"), F.col("text").cast("string").alias("text")).filter("id is not null and text is not null")


def _posted(rows: DataFrame, kind: str, lengths: tuple[int, ...] | None = None) -> DataFrame:
    """(key, n, hash, at) of rows (key, text): the kept grams (n = 0), and windows of n words: of the lengths given, or without any
    an item's own."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        start_task()
        for batch in batches:
            for row, data, offsets in pieces(batch.column(1)):
                hashes, _, _, first = word_hashes(data, offsets, ALNUM)
                grams, at = _kept(hashes, first)
                parts = [(0, grams, at)]
                if lengths is None:
                    parts += [(n, own, int(first[k]) + np.arange(len(own))) for k, n, own in _windows(hashes, first)]
                for n in lengths or ():
                    where = np.flatnonzero(_owners(first, n) >= 0)
                    parts.append((n, gram_hashes(hashes, n)[where] if len(where) else np.zeros(0, _U), where))
                for n, own, where in parts:
                    owner = np.searchsorted(first, where, "right") - 1
                    for i in range(0, len(own), 1 << 16):
                        cut = slice(i, i + (1 << 16))
                        yield pa.RecordBatch.from_arrays(
                            [batch.column(0).take(pa.array(row + owner[cut])), pa.array(np.full(len(own[cut]), n), pa.int32()), pa.array(own[cut].view(np.int64)), pa.array(where[cut] - first[owner[cut]], pa.int64())],
                            ["key", "n", "hash", "at"],
                        )

    return rows.select("key", "text").mapInArrow(run, f"key {kind}, n int, hash long, at long")


def _joined(docs: DataFrame, benchmark: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The distributed way: (key, spans, items) per different text with a hit, and docs with its key, the 128-bit hash of the text."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    keyed = docs.withColumn(KEY, F.unhex(F.md5(text)))
    texts = keyed.select(F.col(KEY).alias("key"), text.alias("text"))
    items = materialise(_posted(_items(benchmark).select(F.col("id").alias("key"), "text"), "string").select("key", "n", "hash").distinct(), "items")
    lengths = tuple(sorted(r["n"] for r in items.filter(f"n between 1 and {WINDOW - 1}").select("n").distinct().collect()))  # nine at most
    wins = items.filter("n > 0").withColumnRenamed("key", "item")
    # Texts that share a kept gram with an item; only their long windows are formed. Copies of a text are one key.
    seen = _posted(texts, "binary", lengths).distinct()
    seen = materialise(seen.join(items.select("n", "hash").distinct(), ["n", "hash"], "left_semi"), "seen")
    near = seen.filter("n = 0").select("key").distinct()
    long_ = _posted(texts.join(near, "key", "left_semi"), "binary", (WINDOW,)).filter("n > 0").distinct()
    long_ = long_.join(wins.select("n", "hash").distinct(), ["n", "hash"], "left_semi")
    hit = materialise(seen.filter("n > 0").unionByName(long_.select(*seen.columns)), "hits")
    own = hit.select("key", "n", "hash").distinct().join(wins, ["n", "hash"]).select("key", "item").distinct()
    named = own.groupBy("key").agg(F.sort_array(F.collect_list("item")).alias("items"))
    # Windows that overlap or touch make one span: a new one begins where a start lies beyond every earlier end.
    order = Window.partitionBy("key").orderBy("at", "n")
    ends = hit.withColumn("end", F.col("at") + F.col("n")).withColumn("reach", F.max("end").over(order.rowsBetween(Window.unboundedPreceding, -1)))
    ends = ends.withColumn("nth", F.count_if(F.col("reach").isNull() | (F.col("at") > F.col("reach"))).over(order.rowsBetween(Window.unboundedPreceding, 0)))
    spans = ends.groupBy("key", "nth").agg(F.struct(F.min("at").alias("begin"), F.max("end").alias("end")).alias("span"))
    spans = spans.groupBy("key").agg(F.sort_array(F.collect_list("span")).alias("spans"))
    return spans.join(named, "key"), keyed


KEY = "_text_key_of_decontaminate"


def _small(benchmark: DataFrame, max_index_bytes: int) -> Index | None:
    """The index of a benchmark that is small enough for every executor."""
    items = _items(benchmark)
    size = items.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    return index([tuple(r) for r in items.collect()]) if size <= max_index_bytes else None


def contamination(docs: DataFrame, benchmark: DataFrame, max_index_bytes: int = MAX_INDEX_BYTES) -> DataFrame:
    """(doc_id, n_words, spans, items) per row of docs: hit words as merged spans, items as sorted ids."""
    kind = docs.schema["doc_id"].dataType.simpleString()
    ix = _small(benchmark, max_index_bytes)
    if ix is not None:
        return _looked_up(docs, ix, kind)
    found, keyed = _joined(docs.select("doc_id", "text"), benchmark)
    n_words = F.regexp_count(F.coalesce(F.col("text").cast("string"), F.lit("")), F.lit(r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+")).cast("long")
    rows = keyed.select("doc_id", n_words.alias("n_words"), KEY).join(found, F.col(KEY) == F.col("key"), "left")
    return rows.select("doc_id", "n_words", F.coalesce("spans", F.array().cast(_SPANS)).alias("spans"), F.coalesce("items", F.array().cast("array<string>")).alias("items"))


def clean(docs: DataFrame, benchmark: DataFrame, max_index_bytes: int = MAX_INDEX_BYTES) -> DataFrame:
    """The rows of docs that hold no window of the benchmark, unchanged."""
    at = docs.columns.index("text")
    ix = _small(benchmark, max_index_bytes)
    if ix is None:
        found, keyed = _joined(docs, benchmark)
        return keyed.join(found.select("key"), F.col(KEY) == F.col("key"), "left_anti").select(*docs.columns)
    shared = docs.sparkSession.sparkContext.broadcast(ix)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        start_task()
        for batch in batches:
            keep = np.ones(len(batch), bool)
            for row, data, offsets in pieces(batch.column(at)):
                hashes, _, _, first = word_hashes(data, offsets, ALNUM)
                keep[[row + d for d in hits(shared.value, hashes, first)[1]]] = False
            yield batch.filter(pa.array(keep))

    return docs.mapInArrow(run, docs.schema)


def items_digest(items: list[str]) -> str:
    return hashlib.sha256(",".join(items).encode()).hexdigest()
