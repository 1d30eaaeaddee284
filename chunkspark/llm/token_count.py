"""Edit-aware token counts.

A text is cut into segments at places where no pre-token can cross: before a blank that stands
between two characters other than white space. The tokens of a text are then the tokens of its segments, so their
counts form the leaves of a sum tree. An edit re-encodes only the segments it touches and the boundary
context beside them; the leaves it brings are put in place, nodes that grow too wide are split, and only the sums
above them change.

Trees are kept as a table: `grown` gives each document's leaves, `edited` applies a batch of edits to such a table
and gives the same table of the new texts, so a later batch goes on from there. Edits come as a table too (`gathered`).

Defined cases: null reads as the empty text, with 0 tokens; an edit beyond the end appends; a null edit place or
length reads as 0 and a null put as empty; edits of ids that no document has are ignored, and documents that repeat an
id all get its edits; a text without a place to cut is one segment; extra columns are ignored; an empty table gives no rows."""

from __future__ import annotations

import base64
import re
from collections.abc import Callable, Iterator
from itertools import accumulate
from pathlib import Path

import pyarrow as pa
from pyspark.sql import Column, DataFrame, functions as F

SEGMENT = 512
_SAFE = re.compile(r"(?<=\S) (?=\S)")


def encoder(ranks_file: str, pattern: str) -> Callable[[str], int]:
    """A counter of tokens from a file of byte-pair ranks (base64 token and rank per line)."""
    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, Path(ranks_file).read_bytes().splitlines())}
    held = tiktoken.Encoding("counter", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
    return lambda text: len(held.encode_ordinary(text))


def cut(text: str) -> list[str]:
    out, at = [], 0
    while len(text) - at > SEGMENT and (m := _SAFE.search(text, at + SEGMENT)):
        out.append(text[at : m.start()])
        at = m.start()
    out.append(text[at:])
    return out


class Node:
    """A leaf holds a segment's text, an inner node its children; both know their characters and tokens."""

    __slots__ = ("below", "text", "chars", "tokens")

    def __init__(self, below: list[Node] | None = None, text: str = "", tokens: int = 0):
        self.below, self.text = below, text
        self.chars = len(text) if below is None else sum(n.chars for n in below)
        self.tokens = tokens if below is None else sum(n.tokens for n in below)


class SumTree:
    """Sums of characters and tokens over the segments of a text, in nodes of at most 2 * FAN children."""

    FAN = 8

    def __init__(self, text: str, count: Callable[[str], int], leaves: list[tuple[int, int]] | None = None):
        """leaves: (characters, tokens) of each segment, if they are known; nothing is encoded then."""
        self.count, self.encoded = count, 0
        ends = list(accumulate((n for n, _ in leaves or ()), initial=0))
        nodes = self._leaves(text) if leaves is None else [Node(None, text[a:b], n) for a, b, (_, n) in zip(ends, ends[1:], leaves, strict=False)]
        self.root = self._grown(nodes)

    def _leaves(self, text: str) -> list[Node]:
        self.encoded += len(text)
        return [Node(None, s, self.count(s)) for s in cut(text)]

    def _packed(self, nodes: list[Node]) -> list[Node]:
        """One level up: parents of FAN to 2 * FAN nodes (fewer if there are no more)."""
        n = max(1, len(nodes) // self.FAN)
        edges = [len(nodes) * i // n for i in range(n + 1)]
        return [Node(nodes[a:b]) for a, b in zip(edges, edges[1:], strict=False)]

    def _grown(self, nodes: list[Node]) -> Node:
        nodes = self._packed(nodes)
        while len(nodes) > 1:
            nodes = self._packed(nodes)
        return nodes[0]

    def leaves(self) -> Iterator[Node]:
        todo = [self.root]
        while todo:
            node = todo.pop()
            if node.below is None:
                yield node
            else:
                todo.extend(reversed(node.below))

    @property
    def segments(self) -> list[str]:
        return [n.text for n in self.leaves()]

    @property
    def tokens(self) -> int:
        return self.root.tokens

    def _touched(self, a: int, b: int) -> tuple[int, str]:
        """Where the leaves that hold the characters a..b begin, and their text."""
        first, text, todo = None, [], [(0, self.root)]
        while todo:
            start, node = todo.pop()
            if start > b or start + node.chars <= a:
                continue
            if node.below is None:
                first = start if first is None else first
                text.append(node.text)
                continue
            ends = list(accumulate((n.chars for n in node.below), initial=start))
            todo.extend(reversed(list(zip(ends, node.below, strict=False))))
        return (first or 0), "".join(text)

    def _spliced(self, node: Node, a: int, b: int, new: list[Node]) -> list[Node]:
        """The nodes that take a node's place once its leaves within a..b are out and `new` stands at a."""
        below, start = [], 0
        for n in node.below:
            end = start + n.chars
            if end <= a or start >= b:
                below.append(n)
            else:
                here = new if start <= a else []
                below += here if n.below is None else self._spliced(n, a - start, b - start, here)
            start = end
        if not below:
            return []
        return self._packed(below) if len(below) > 2 * self.FAN else [Node(below)]

    def edit(self, at: int, drop: int, put: str) -> None:
        """Replace `drop` characters at `at` by `put`."""
        size = self.root.chars
        at = max(0, min(at, size))
        drop = max(0, min(drop, size - at))
        if not size:
            self.root = self._grown(self._leaves(put))
            return
        # A cut's context is one character to either side.
        first, text = self._touched(max(0, min(at, size - 1) - 2), min(size - 1, at + drop + 1))
        fresh = text[: at - first] + put + text[at - first + drop :]
        nodes = self._spliced(self.root, first, first + len(text), self._leaves(fresh) if fresh else [])
        self.root = self._grown(nodes) if len(nodes) > 1 else nodes[0] if nodes else self._grown(self._leaves(""))
        while self.root.below[0].below is not None and len(self.root.below) == 1:
            self.root = self.root.below[0]


_LEAVES = "array<struct<chars:long,tokens:long>>"
_ARROW_LEAVES = pa.list_(pa.struct([("chars", pa.int64()), ("tokens", pa.int64())]))
EDITS = "array<struct<at:long,drop:long,put:string>>"


def _run(rows: DataFrame, ranks_file: str, pattern: str, known: bool, keep: bool = True) -> DataFrame:
    """(doc_id, n_chars, n_tokens, n_segments, edited_chars, edited_tokens, recoded_chars, and if keep the edited text and its
    leaves) of rows (doc_id, text, edits, leaves)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count = encoder(ranks_file, pattern)
        for batch in batches:
            done = []
            for i in range(len(batch)):
                text = batch.column(1)[i].as_py() or ""
                leaves = [(n["chars"], n["tokens"]) for n in batch.column(3)[i].as_py() or ()] if known else None
                tree = SumTree(text, count, leaves or None)
                tokens, segments, before = tree.tokens, sum(1 for _ in tree.leaves()), tree.encoded
                for e in batch.column(2)[i].as_py() or ():
                    tree.edit(e["at"] or 0, e["drop"] or 0, e["put"] or "")
                done.append((len(text), tokens, segments, tree.root.chars, tree.tokens, tree.encoded - before))
                if keep:  # a row at a time: a text may be very long
                    held = list(tree.leaves())
                    own = [pa.array(["".join(n.text for n in held)], pa.string()), pa.array([[{"chars": n.chars, "tokens": n.tokens} for n in held]], _ARROW_LEAVES)]
                    yield pa.RecordBatch.from_arrays([batch.column(0).slice(i, 1), *(pa.array([c], pa.int64()) for c in done.pop()), *own], ["doc_id", *_NAMES, "text", "leaves"])
            if done:
                yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, pa.int64()) for c in zip(*done, strict=True))], ["doc_id", *_NAMES])

    kind = rows.schema["doc_id"].dataType.simpleString()
    return rows.select("doc_id", "text", "edits", "leaves").mapInArrow(run, f"doc_id {kind}, " + ", ".join(f"{n} long" for n in _NAMES) + (f", text string, leaves {_LEAVES}" if keep else ""))


_NAMES = ("n_chars", "n_tokens", "n_segments", "edited_chars", "edited_tokens", "recoded_chars")


def grown(docs: DataFrame, ranks_file: str, pattern: str) -> DataFrame:
    """(doc_id, text, n_tokens, leaves): the segment tree of each row of docs, by its leaves (characters, tokens)."""
    rows = docs.select("doc_id", F.col("text").cast("string").alias("text"), F.lit(None).cast(EDITS).alias("edits"), F.lit(None).cast(_LEAVES).alias("leaves"))
    return _run(rows, ranks_file, pattern, False).select("doc_id", "text", "n_tokens", "leaves")


def gathered(edits: DataFrame) -> DataFrame:
    """(doc_id, edits) of a table of edits: doc_id, edit_no, at, drop, put, applied in order of edit_no (then of the others)."""
    one = F.struct("edit_no", F.col("at").cast("long").alias("at"), F.col("drop").cast("long").alias("drop"), F.col("put").cast("string").alias("put"))
    return edits.groupBy("doc_id").agg(F.transform(F.sort_array(F.collect_list(one)), lambda e: F.struct(e["at"].alias("at"), e["drop"].alias("drop"), e["put"].alias("put"))).alias("edits"))


def edited(trees: DataFrame, edits: DataFrame, ranks_file: str, pattern: str) -> DataFrame:
    """(doc_id, text, n_tokens, leaves, recoded_chars) of trees (from `grown` or from here) after a table of edits. Segments that
    no edit touches keep their counts; nothing else is encoded."""
    rows = trees.select("doc_id", "text", "leaves").join(gathered(edits).withColumnRenamed("doc_id", "edited_id"), F.col("doc_id") == F.col("edited_id"), "left")
    return _run(rows, ranks_file, pattern, True).select("doc_id", "text", F.col("edited_tokens").alias("n_tokens"), "leaves", "recoded_chars")


def recounted(docs: DataFrame, ranks_file: str, pattern: str, edits: Column | Callable[[], Column]) -> DataFrame:
    """(doc_id, n_chars, n_tokens, n_segments, edited_chars, edited_tokens, recoded_chars) per row of docs.
    edits: a column of EDITS over docs (or a function that makes it), applied in turn; recoded_chars are the characters encoded again for them."""
    edits = edits if isinstance(edits, Column) else edits()
    rows = docs.select("doc_id", F.col("text").cast("string").alias("text"), edits.cast(EDITS).alias("edits"), F.lit(None).cast(_LEAVES).alias("leaves"))
    return _run(rows, ranks_file, pattern, False, keep=False)
