"""Language identification, word first: a word known from training is scored by its log frequency in each
language; an unseen word falls back to its character 4-grams, then 3-grams, 2-grams and single letters,
the longest length at which any of its grams is known.

A word is a run of letters and the marks that go with them; digits and number signs are none. Words are counted in
Spark over a sample of labelled documents, at most about `max_fit_docs` of them: each language gets an equal share,
drawn by a hash of id and text, and a language with fewer documents is taken whole. This sample is the only
bound: all of its words and grams are learned, and counted in Spark.

Defined cases: a null text or one without a letter is `und` with score 0, as is every text without
training rows; ties go to the language that is first by name; rows with a null lang aren't learned
from, and rows that repeat id, text and lang are learned once; extra columns are ignored; an empty table gives no rows."""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterable, Iterator
from functools import cached_property

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import Column, DataFrame, functions as F

from chunkspark.session import discard, materialise

#: Bound of the training sample.
MAX_FIT_DOCS = 12_000
#: Languages, one short row each, that are broadcast; more are joined by shuffle.
BROADCAST_LANGS = 10_000
LONGEST = 4
_WORD = regex.compile(r"\p{L}[\p{L}\p{M}]*")
_CACHE = 300_000


def words(text: str) -> list[str]:
    return _WORD.findall(text.lower())


def grams(word: str, n: int) -> list[str]:
    padded = f"_{word}_" if n > 1 else word
    return [padded[i : i + n] for i in range(len(padded) - n + 1)]


class Model:
    """langs; the known keys (words, then grams of 1, 2... characters), and for each key a row of log frequencies in `logs`.

    Look-up tables are made where they are first used, so what is sent to the executors is Arrow strings and one matrix."""

    def __init__(self, langs: tuple[str, ...], keys: tuple[pa.Array, ...], counts: np.ndarray, smooth: float = 0.5):
        """counts: a row for each key of all of `keys`, a column for each language."""
        self.langs, self.keys = langs, keys
        logs, at = [np.zeros((0, len(langs)), np.float32)], 0
        for own in keys:
            held = counts[at : at + len(own)]
            logs.append(np.log((held + smooth) / (held.sum(axis=0) + smooth * len(own))).astype(np.float32))
            at += len(own)
        self.logs = np.concatenate(logs)

    @cached_property
    def places(self) -> tuple[dict[str, int], ...]:
        out, at = [], 0
        for own in self.keys:
            out.append(dict(zip(own.to_pylist(), range(at, at + len(own)), strict=True)))
            at += len(own)
        return tuple(out)

    def word(self, w: str) -> np.ndarray:
        """Log score of one word in each language."""
        words, *parts = self.places
        known = words.get(w)
        if known is not None:
            return self.logs[known]
        for n in range(LONGEST, 0, -1):
            found = [i for g in grams(w, n) if (i := parts[n - 1].get(g)) is not None]
            if found:
                return self.logs[found].mean(axis=0, dtype=np.float64)
        return np.zeros(len(self.langs))


def build(rows: Iterable[tuple[str, str, int]]) -> Model:
    """rows: (lang, word, count). The model of a few words, as `train` counts them in Spark."""
    rows = list(rows)
    langs = sorted({r[0] for r in rows})
    tables: list[dict[str, np.ndarray]] = [{} for _ in range(LONGEST + 1)]
    for lang, w, n in rows:
        for k, table in enumerate(tables):
            for g in grams(w, k) if k else [w]:
                table.setdefault(g, np.zeros(len(langs)))[langs.index(lang)] += n
    counts = [v for t in tables for v in t.values()]
    return Model(tuple(langs), tuple(pa.array(list(t), pa.string()) for t in tables), np.array(counts).reshape(len(counts), len(langs)))


def _counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    found: Counter = Counter()

    def out() -> pa.RecordBatch:
        keys = list(found)
        done = pa.RecordBatch.from_arrays([pa.array([k[0] for k in keys], pa.string()), pa.array([k[1] for k in keys], pa.string()), pa.array([found[k] for k in keys], pa.int64())], ["lang", "word", "n"])
        found.clear()
        return done

    for batch in batches:
        for lang, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            found.update((lang, w) for w in words(text or ""))
            if len(found) > 200_000:
                yield out()
    if found:
        yield out()


def sample(docs: DataFrame, max_fit_docs: int = MAX_FIT_DOCS) -> DataFrame:
    """(lang, text) of at most about max_fit_docs different rows of docs, an equal share for each language."""
    rows = docs.filter("lang is not null and text is not null").select(F.col("lang").cast("string").alias("lang"), F.col("text").cast("string").alias("text"), F.xxhash64("doc_id", "text").alias("h"))
    sizes = materialise(rows.groupBy("lang").agg(F.approx_count_distinct("h").alias("n")), "languages")
    n_langs = sizes.count()
    quota = max_fit_docs / max(1, n_langs)
    # The share of hashes to take, in steps of 2^-32.
    share = F.least(F.lit(1.0), F.lit(quota) / F.col("n"))
    upto = sizes.select(F.col("lang").alias("l"), (share * (1 << 32)).cast("long").alias("upto"))
    picked = rows.join(F.broadcast(upto) if n_langs <= BROADCAST_LANGS else upto, F.col("lang") == F.col("l"))
    return picked.filter(F.shiftrightunsigned("h", 32) < F.col("upto")).dropDuplicates(["lang", "h"]).select("lang", "text")


def _keys(word: Column) -> Column:
    """Array of (k, key): the word itself (k = 0) and its grams of k characters."""
    padded = F.concat(F.lit("_"), word, F.lit("_"))

    def cut(text: Column, k: int) -> Column:
        starts = F.sequence(F.lit(1), F.greatest(F.length(text) - (k - 1), F.lit(1)))
        every = F.transform(starts, lambda i: F.struct(F.lit(k).alias("k"), F.substr(text, i, F.lit(k)).alias("key")))
        return F.filter(every, lambda x: F.length(x["key"]) == k)

    return F.concat(F.array(F.struct(F.lit(0).alias("k"), word.alias("key"))), *[cut(padded if k > 1 else word, k) for k in range(1, LONGEST + 1)])


def train(docs: DataFrame, max_fit_docs: int = MAX_FIT_DOCS) -> Model:
    """Learn from the text and lang of docs."""
    counted = sample(docs, max_fit_docs).mapInArrow(_counted, "lang string, word string, n long")
    words_ = materialise(counted.groupBy("lang", "word").agg(F.sum("n").alias("n")), "words")
    langs = sorted(r[0] for r in words_.select("lang").distinct().collect())
    each = words_.select("lang", "n", F.explode(_keys(F.col("word"))).alias("x")).select("lang", "n", "x.k", "x.key")
    counts = [F.coalesce(F.sum(F.when(F.col("lang") == x, F.col("n"))), F.lit(0)).alias(f"n{i}") for i, x in enumerate(langs)]
    if not langs:
        return build([])
    held = each.groupBy("k", "key").agg(*counts).orderBy("k", "key").toArrow()
    discard(words_)
    k = held.column("k").to_numpy()
    keys = held.column("key").combine_chunks()
    edges = np.searchsorted(k, np.arange(LONGEST + 2))
    parts = tuple(pa.concat_arrays([keys[a:b]]) for a, b in zip(edges.tolist(), edges[1:].tolist(), strict=False))
    return Model(tuple(langs), parts, np.stack([held.column(f"n{i}").to_numpy() for i in range(len(langs))], axis=1))


def predict(docs: DataFrame, model: Model) -> DataFrame:
    """(doc_id, lang_pred, score) per row of docs; score is the posterior of the predicted language."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value
        size = len(model.langs)
        at: dict[str, int] = {}
        table = np.zeros((_CACHE, max(size, 1)), np.float32)
        for batch in batches:
            langs, scores = [], []
            for text in batch.column(1):
                own = words(text.as_py() or "")
                if not own or not size:
                    langs.append("und")
                    scores.append(0.0)
                    continue
                total = np.zeros(size)
                for i in range(0, len(own), 100_000):
                    part = own[i : i + 100_000]
                    if len(at) + len(part) > _CACHE:
                        at.clear()
                    for w in part:
                        if w not in at:
                            table[len(at)] = model.word(w)
                            at[w] = len(at)
                    total += table[[at[w] for w in part]].sum(axis=0, dtype=np.float64)
                best = int(total.argmax())
                langs.append(model.langs[best])
                scores.append(float(1 / np.exp(total - total[best]).sum()))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(langs, pa.string()), pa.array(scores, pa.float64())], ["doc_id", "lang_pred", "score"])

    docs = docs.select("doc_id", F.col("text").cast("string"))
    return docs.mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, lang_pred string, score double")
