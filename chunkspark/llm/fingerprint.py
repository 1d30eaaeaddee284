"""Document fingerprints by winnowing, in DataFrame functions alone.

A run of up to PIECE_CHARS characters without white space is a token. A longer run (scripts that don't
space words, encoded strings) has a token at each of its characters: that one and the next ones, RUN_CHARS in
all or up to the run's end; one character repeated is a token of up to PIECE_CHARS, counted from where the
repetition begins. So tokens depend on the characters beside them, not on their place in a long run.
Each GRAM tokens in a row are hashed; in every window of SPAN consecutive hashes the least is kept, the
rightmost among equals, with its position. Two texts that share GRAM + SPAN - 1 tokens in a row therefore share
a kept hash: within long runs, GRAM + SPAN + RUN_CHARS - 2 characters if none is repeated at once. A text with
fewer tokens than a gram is one gram; with fewer hashes than a window, one window.

Positions are kept in POSITION_BITS bits (a longer text's positions wrap there; hashes don't).

Defined cases: null reads as the empty text, which has an empty fingerprint; two empty fingerprints
are alike (1.0), an empty and another aren't (0.0); extra columns are ignored; an empty table gives
no rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window, functions as F

from chunkspark.session import materialise

GRAM, SPAN, PIECE_CHARS, RUN_CHARS, POSITION_BITS = 4, 10, 16, 5, 24
_LOW = (1 << POSITION_BITS) - 1
_HIGH = (1 << (63 - POSITION_BITS)) - 1
#: Rows of a range of neighbours, and into how many parts one level of ranges is cut.
BUCKET_ROWS, PARTS = 250, 1024
#: Bounds of ranges (8 bytes each), or heads of ranges, that are broadcast; more are joined by shuffle.
BROADCAST_BOUNDS, BROADCAST_HEADS = 1_000_000, 200_000
#: Group 1 is the token. A match takes a whole run, a repetition, or one character of a longer run.
_WHOLE = f"(?<!\\S)\\S{{1,{PIECE_CHARS}}}+(?!\\S)"
_TOKEN = f"(?=({_WHOLE}|(\\S)\\2{{1,{PIECE_CHARS - 1}}}+|\\S{{1,{RUN_CHARS}}}+))(?:{_WHOLE}|(\\S)\\3{{1,{PIECE_CHARS - 1}}}+|\\S)"


def _let(value: Column, body) -> Column:
    """body(value) with value computed once per row."""
    return F.transform(F.array(value), body)[0]


def winnowed(text: Column) -> Column:
    """array<long> of kept (hash, position) pairs, packed, in text order."""
    tokens = F.transform(F.regexp_extract_all(text, F.lit(_TOKEN), F.lit(1)), lambda w: F.xxhash64(w))

    def pack(hash_: Column, i: Column) -> Column:
        return F.shiftleft(hash_.bitwiseAND(F.lit(_HIGH)), POSITION_BITS).bitwiseOR(F.lit(_LOW) - i.cast("long").bitwiseAND(F.lit(_LOW)))

    def grams(h: Column) -> Column:
        many = F.transform(F.sequence(F.lit(0), F.size(h) - GRAM), lambda i: pack(F.xxhash64(*[F.get(h, i + k) for k in range(GRAM)]), i))
        few = F.array(pack(F.xxhash64(F.aggregate(h, F.lit(0).cast("long"), lambda a, x: F.xxhash64(a, x))), F.lit(0)))
        return F.when(F.size(h) >= GRAM, many).when(F.size(h) > 0, few).otherwise(F.array().cast("array<long>"))

    def kept(g: Column) -> Column:
        many = F.transform(F.sequence(F.lit(1), F.size(g) - (SPAN - 1)), lambda i: F.array_min(F.slice(g, i, SPAN)))
        return F.array_distinct(F.when(F.size(g) > SPAN, many).when(F.size(g) > 0, F.array(F.array_min(g))).otherwise(F.array().cast("array<long>")))

    return _let(tokens, lambda h: _let(grams(h), kept))


def hashes(kept: Column) -> Column:
    return F.array_distinct(F.transform(kept, lambda x: F.shiftright(x, POSITION_BITS)))


def positions(kept: Column) -> Column:
    return F.transform(kept, lambda x: F.lit(_LOW) - x.bitwiseAND(F.lit(_LOW)))


def shown(kept: Column) -> Column:
    """The fingerprint as text: hexadecimal hash:position, comma-joined."""
    pair = lambda x: F.concat(F.hex(F.shiftright(x, POSITION_BITS)), F.lit(":"), (F.lit(_LOW) - x.bitwiseAND(F.lit(_LOW))).cast("string"))
    return F.array_join(F.transform(kept, pair), ",")


def likeness(a: Column, b: Column) -> Column:
    """Jaccard similarity of two arrays of distinct hashes."""
    both = F.size(F.array_intersect(a, b))
    return F.when((F.size(a) == 0) & (F.size(b) == 0), F.lit(1.0)).otherwise(both / (F.size(a) + F.size(b) - both))


def _upto(bounds: Column, value: Column, strictly: bool) -> Column:
    """How many of the ascending bounds (fewer than PARTS) are below value, or equal to it unless strictly: a binary search."""

    def step(found: Column, power: Column) -> Column:
        here = F.get(bounds, found + power - 1)
        return F.when((here < value) if strictly else (here <= value), found + power).otherwise(found)

    return F.aggregate(F.array(*[F.lit(1 << k) for k in range(PARTS.bit_length() - 1, -1, -1)]), F.lit(0), step)


def _range(bounds: Column, value: Column, tie: Column) -> Column:
    """The range of a row, from 0 on. A value that several bounds repeat is cut by the tie, so ranges ascend with (value, tie)."""
    low, high = _upto(bounds, value, True), _upto(bounds, value, False)
    return low + F.floor((F.shiftright(tie, 32) + F.lit(1 << 31)) * (high - low + 1) / F.lit(1 << 32)).cast("int")


def bucketed(docs: DataFrame, bucket_rows: int = BUCKET_ROWS, most_parts: int = PARTS) -> tuple[DataFrame, int, int]:
    """docs (key, tie, ...) with a LONG `bucket`: ranges of about bucket_rows rows that ascend with (key, tie); how many
    there are, about; and the width of the buckets' leading part.

    Bounds are quantiles of the keys, so clustered and outlying keys fill ranges evenly. A level cuts each range of the
    one before into up to most_parts, and there are as many levels as the rows need. Quantiles are doubles: they are taken
    of distances from about the range's median, which these hold more exactly, and compared as whole numbers."""
    n, made, width = docs.count(), 1, 1
    docs = docs.withColumn("bucket", F.lit(0).cast("long"))
    exact = lambda c: c.cast("decimal(20,0)")
    while n // (bucket_rows * made) > 1:
        parts = min(most_parts, n // (bucket_rows * made))
        small = made * parts <= BROADCAST_BOUNDS
        middle = docs.groupBy("bucket").agg(F.percentile_approx("key", 0.5, F.lit(100)).alias("middle"))
        far = docs.select("bucket", "key").join(F.broadcast(middle) if small else middle, "bucket").withColumn("far", (exact(F.col("key")) - exact(F.col("middle"))).cast("double"))
        cuts = F.percentile_approx("far", F.array(*[F.lit((i + 1) / parts) for i in range(parts - 1)]), F.lit(20 * parts))
        least, most = F.lit(-(1 << 63)), F.lit((1 << 63) - 1)
        bounds = F.transform("cuts", lambda c: F.greatest(exact(least), F.least(exact(most), exact(F.col("middle")) + exact(c))).cast("long"))
        table = materialise(far.groupBy("bucket", "middle").agg(cuts.alias("cuts")).select("bucket", bounds.alias("bounds")), "ranges")
        docs = docs.join(F.broadcast(table) if small else table, "bucket")
        docs = docs.withColumn("bucket", F.col("bucket") * (most_parts + 1) + _range(F.col("bounds"), F.col("key"), F.col("tie"))).drop("bounds")
        made, width = made * parts, width * (most_parts + 1 if made > 1 else 1)
    return docs, made, width


def with_next(docs: DataFrame, bucket_rows: int = BUCKET_ROWS, most_parts: int = PARTS) -> DataFrame:
    """(doc_id, text, tie, bucket, copy): each text in a range of neighbours in descending order of id (null last, ties by a
    hash of the text), and after them (copy = 1) the head of the next range; after the last range comes the first.

    Only a range of about bucket_rows rows is sorted at a time, and one shuffle of the texts is enough. Rows that repeat
    both id and text stay in one range."""
    docs = docs.select(F.col("doc_id").cast("long"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    docs = docs.withColumn("key", F.coalesce("doc_id", F.lit(-(1 << 63)))).withColumn("tie", F.xxhash64("text"))
    own, made, width = bucketed(docs, bucket_rows, most_parts)
    heads = own.groupBy("bucket").agg(F.max(F.struct("key", "tie")).alias("head")).withColumn("lead", F.floor(F.col("bucket") / width))
    heads = materialise(heads, "heads")
    # A head goes to the next higher range; from the top of one leading part to the bottom of the next, and from the last to the first.
    up = Window.partitionBy("lead").orderBy("bucket")
    every = Window.partitionBy(F.lit(0))  # at most PARTS + 1 rows
    over = heads.groupBy("lead").agg(F.min("bucket").alias("bottom"))
    over = over.select("lead", F.coalesce(F.lead("bottom").over(every.orderBy("lead")), F.min("bottom").over(every)).alias("over"))
    sent = heads.withColumn("next", F.lead("bucket").over(up)).join(F.broadcast(over), "lead")
    sent = sent.select(F.col("bucket").alias("b"), "head", F.coalesce("next", "over").alias("to"))
    own = own.join(F.broadcast(sent) if made <= BROADCAST_HEADS else sent, (F.col("bucket") == F.col("b")) & (F.struct("key", "tie") == F.col("head")), "left")
    here, there = F.struct("bucket", F.lit(0).alias("copy")), F.struct(F.col("to").alias("bucket"), F.lit(1).alias("copy"))
    at = F.explode(F.when(F.col("to").isNull(), F.array(here)).otherwise(F.array(here, there)))
    return own.withColumn("at", at).select("doc_id", "text", "tie", "at.bucket", "at.copy")


def order() -> Window:
    return Window.partitionBy("bucket").orderBy("copy", F.col("doc_id").desc_nulls_last(), F.col("tie").desc())


def fingerprints(docs: DataFrame) -> DataFrame:
    """(doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next) per row of
    docs. Edited: the last half of a text replaced by as much of the start of the next document."""
    rows = with_next(docs).withColumn("next_text", F.lead("text").over(order()))
    n = F.length("text")
    half = F.floor(n / 2).cast("int")
    edited = F.concat(F.substr("text", F.lit(1), n - half), F.substr(F.coalesce("next_text", F.lit("")), F.lit(1), half))
    rows = rows.select("doc_id", "copy", "bucket", "tie", n.cast("long").alias("n_chars"), winnowed(F.col("text")).alias("kept"), edited.alias("edited"))
    rows = rows.withColumn("next_kept", F.lead("kept").over(order())).filter("copy = 0")
    rows = rows.select("doc_id", "n_chars", F.sha2("edited", 256).alias("edited_sha256"), "kept", "next_kept", winnowed(F.col("edited")).alias("edited_kept"))
    rows = rows.withColumn("h", hashes(F.col("kept")))
    return rows.select(
        "doc_id",
        "n_chars",
        "edited_sha256",
        shown(F.col("kept")).alias("fingerprint"),
        shown(F.col("edited_kept")).alias("edited_fingerprint"),
        likeness(F.col("h"), hashes(F.col("edited_kept"))).alias("near_edited"),
        likeness(F.col("h"), hashes(F.coalesce("next_kept", F.array().cast("array<long>")))).alias("near_next"),
    )
