"""Quality classifier: histogram gradient-boosted trees over document statistics.

Statistics come from whole texts, vectorised over bytes and words. Trees are grown level by level on
quantile bins with a logistic loss, on at most `max_fit_rows` labelled documents (a bounded sample by
hash, so the fit is a bounded job at any corpus size), and flattened into five arrays. Scoring walks
all trees for a batch of documents with numpy, one step per level.

Defined cases: null reads as the empty text and is scored; labels other than 0 and 1 and labels without a
document are ignored, repeated ones are averaged (ties read as 0); without labels of both kinds the
score is their share, or 0.5; extra columns are ignored; an empty table gives no rows."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, functions as F

from chunkspark.llm.words import FOLD, NOT_SPACE, gram_hashes, pieces, start_task, word_hashes

#: Bound of the sample that trees are fitted on.
MAX_FIT_ROWS = 20_000

_LINE = np.ones(256, bool)
_LINE[0x0A] = False


def _classes() -> np.ndarray:
    out = np.full(256, 9, np.uint8)
    out[0x00:0x21] = 0
    out[0x0A] = 1
    out[0x30:0x3A] = 2
    out[0x41:0x5B] = 3
    out[0x61:0x7B] = 4
    out[0x80:] = 5
    for c in b".,;:'\"()-":
        out[c] = 6
    for c in b"!?":
        out[c] = 7
    for c in b"|/\\<>{}[]_=+~^`":
        out[c] = 8
    return out


_CLASS = _classes()
N_CLASSES = 10
NAMES = [f"share_{i}" for i in range(N_CLASSES)] + [
    "log_bytes", "log_words", "word_bytes", "max_word", "short_words", "distinct_words", "top_word", "repeated_grams",
    "log_lines", "repeated_lines", "line_bytes", "upper_first", "marked_words",
]


def _ratio(a: np.ndarray | float, b: np.ndarray | float) -> np.ndarray:
    return a / np.maximum(b, 1)


def statistics(data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """One row of NAMES per document."""
    n = len(offsets) - 1
    size = np.diff(offsets)
    out = np.zeros((n, len(NAMES)), np.float32)
    if len(data):
        kinds = _CLASS[data]
        full = np.flatnonzero(size)
        for c in range(N_CLASSES):
            out[full, c] = np.add.reduceat(kinds == c, offsets[:-1][full], dtype=np.int64) / size[full]
    hashes, starts, ends, first = word_hashes(data, offsets, NOT_SPACE)
    lines, ls, le, lfirst = word_hashes(data, offsets, _LINE, fold=False)
    lengths = ends - starts
    upper = (data[starts] >= 0x41) & (data[starts] < 0x5B) if len(starts) else np.zeros(0, bool)
    tail = _CLASS[data[ends - 1]] if len(ends) else np.zeros(0, np.uint8)
    marked = (tail == 9) | (tail == 8) | (tail == 7)
    grams = gram_hashes(hashes, 3)
    out[:, 10] = np.log1p(size)
    words = np.diff(first)
    out[:, 11] = np.log1p(words)
    out[:, 18] = np.log1p(np.diff(lfirst))
    for i in range(n):
        a, b = first[i], first[i + 1]
        if a == b:
            continue
        m = b - a
        own = lengths[a:b]
        _, counts = np.unique(hashes[a:b], return_counts=True)
        g = grams[a : max(a, b - 2)]
        la, lb = lfirst[i], lfirst[i + 1]
        out[i, 12] = own.mean()
        out[i, 13] = np.log1p(own.max())
        out[i, 14] = (own <= 3).mean()
        out[i, 15] = len(counts) / m
        out[i, 16] = counts.max() / m
        out[i, 17] = 1 - _ratio(len(np.unique(g)), len(g)) if len(g) else 0
        out[i, 19] = 1 - len(np.unique(lines[la:lb])) / max(1, lb - la)
        out[i, 20] = np.log1p((le[la:lb] - ls[la:lb]).mean()) if lb > la else 0
        out[i, 21] = upper[a:b].mean()
        out[i, 22] = marked[a:b].mean()
    return out


@dataclass(frozen=True)
class Trees:
    """All trees in one set of arrays; a leaf points at itself and sends everything left."""

    roots: np.ndarray
    feature: np.ndarray
    limit: np.ndarray
    left: np.ndarray
    right: np.ndarray
    value: np.ndarray
    base: float
    depth: int

    def score(self, x: np.ndarray) -> np.ndarray:
        if not len(self.roots) or not len(x):
            return np.full(len(x), 1 / (1 + np.exp(-self.base)))
        at = np.broadcast_to(self.roots, (len(x), len(self.roots))).copy()
        rows = np.arange(len(x))[:, None]
        for _ in range(self.depth):
            at = np.where(x[rows, self.feature[at]] <= self.limit[at], self.left[at], self.right[at])
        return 1 / (1 + np.exp(-(self.base + self.value[at].sum(axis=1))))


def fit(x: np.ndarray, y: np.ndarray, trees: int = 80, depth: int = 4, rate: float = 0.15, bins: int = 64, least: int = 20, ridge: float = 1.0) -> Trees:
    """Boosted trees for labels y (0/1). Rows with the same features are interchangeable."""
    share = float(np.clip(y.mean() if len(y) else 0.5, 1e-4, 1 - 1e-4))
    base = float(np.log(share / (1 - share)))
    none = np.zeros(0, np.int64)
    if len(y) < 2 * least or y.min() == y.max():
        return Trees(none, none, none.astype(np.float32), none, none, none.astype(float), base, depth)
    cuts = [np.unique(np.quantile(x[:, f], np.linspace(0, 1, bins + 1)[1:-1]).astype(np.float32)) for f in range(x.shape[1])]
    codes = np.stack([np.searchsorted(c, x[:, f]) for f, c in enumerate(cuts)], axis=1)
    feature, limit, left, right, value, roots = [], [], [], [], [], []
    margin = np.full(len(y), base)

    def leaf(v: float = 0.0) -> int:
        i = len(feature)
        feature.append(0), limit.append(np.inf), left.append(i), right.append(i), value.append(v)
        return i

    for _ in range(trees):
        p = 1 / (1 + np.exp(-margin))
        g, h = p - y, np.maximum(p * (1 - p), 1e-6)
        node = np.zeros(len(y), np.int64)
        root = leaf()
        roots.append(root)
        open_ = {0: root}
        for level in range(depth + 1):
            width = max(open_) + 2  # the last slot holds rows in finished leaves
            gs, hs = np.bincount(node, g, width), np.bincount(node, h, width)
            best = {k: (1e-3, -1, -1) for k in open_}
            if level < depth:
                for f, c in enumerate(cuts):
                    m = len(c) + 1
                    flat = node * m + codes[:, f]
                    G = np.bincount(flat, g, width * m).reshape(width, m).cumsum(1)[:, :-1]
                    H = np.bincount(flat, h, width * m).reshape(width, m).cumsum(1)[:, :-1]
                    N = np.bincount(flat, minlength=width * m).reshape(width, m).cumsum(1)
                    ok = (N[:, :-1] >= least) & (N[:, -1:] - N[:, :-1] >= least)
                    gain = np.where(ok, G**2 / (H + ridge) + (gs[:, None] - G) ** 2 / (hs[:, None] - H + ridge) - (gs**2 / (hs + ridge))[:, None], -1)
                    for k in open_:
                        if gain.shape[1] and (b := int(gain[k].argmax())) >= 0 and gain[k, b] > best[k][0]:
                            best[k] = (gain[k, b], f, b)
            later, shift = {}, np.full(width, -1)
            for k, i in open_.items():
                _, f, b = best[k]
                if f < 0:
                    value[i] = -rate * gs[k] / (hs[k] + ridge)
                    continue
                feature[i], limit[i] = f, float(cuts[f][b])
                left[i], right[i] = leaf(), leaf()
                shift[k] = len(later)
                later |= {len(later): left[i], len(later) + 1: right[i]}
            if not later:
                for k, i in open_.items():
                    margin[node == k] += value[i]
                break
            going = np.full(len(y), -1)
            for k, i in open_.items():
                own = np.flatnonzero(node == k)
                if shift[k] < 0:
                    margin[own] += value[i]
                else:
                    going[own] = shift[k] + (codes[own, feature[i]] > np.searchsorted(cuts[feature[i]], limit[i]))
            node = np.where(going >= 0, going, len(later))
            open_ = later
    array = lambda v, t: np.array(v, t)
    return Trees(array(roots, np.int64), array(feature, np.int64), array(limit, np.float32), array(left, np.int64), array(right, np.int64), array(value, float), base, depth)


def bucket(doc_id: Column, n: int) -> Column:
    """crc32 of the id as text, modulo n; a null id reads as empty text."""
    return F.pmod(F.crc32(F.coalesce(doc_id.cast("string"), F.lit(""))), F.lit(n))


def _measured(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    start_task()
    for batch in batches:
        for row, data, offsets in pieces(batch.column(1)):
            x = statistics(data, offsets)
            yield pa.RecordBatch.from_arrays([batch.column(0).slice(row, len(x)), pa.array(list(x), pa.list_(pa.float32()))], ["y", "x"])


def train(docs: DataFrame, labels: DataFrame, max_fit_rows: int = MAX_FIT_ROWS) -> Trees:
    """Fit on labelled documents; labels: doc_id, quality."""
    known = labels.filter("quality in (0, 1) and doc_id is not null").groupBy("doc_id").agg((F.avg("quality") > 0.5).cast("double").alias("y"))
    sample = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_fit_rows)
    held = docs.select("doc_id", F.col("text").cast("string").alias("text")).join(F.broadcast(sample), "doc_id").select("y", "text")
    rows = held.mapInArrow(_measured, "y double, x array<float>").toPandas()
    if not len(rows):
        return fit(np.zeros((0, len(NAMES)), np.float32), np.zeros(0))
    x, y = np.stack(rows["x"].to_numpy()), rows["y"].to_numpy()
    order = np.lexsort((*x.T, y))  # the order of rows from Spark doesn't matter
    return fit(x[order], y[order])


def score(docs: DataFrame, trees: Trees) -> DataFrame:
    """(doc_id, score) per row of docs."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        start_task()
        for batch in batches:
            for row, data, offsets in pieces(batch.column(1)):
                s = trees.score(statistics(data, offsets))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(row, len(s)), pa.array(s, pa.float64())], ["doc_id", "score"])

    docs = docs.select("doc_id", F.col("text").cast("string"))
    return docs.mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, score double")


def passing(docs: DataFrame, trees: Trees, least: float = 0.5) -> DataFrame:
    """The rows of docs that score at least `least`, unchanged. Rows pass through once, with no join."""
    names = docs.columns
    at = names.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        start_task()
        for batch in batches:
            keep = [trees.score(statistics(data, offsets)) >= least for _, data, offsets in pieces(batch.column(at))]
            if keep:
                yield batch.filter(pa.array(np.concatenate(keep)))

    return docs.mapInArrow(run, docs.schema)
