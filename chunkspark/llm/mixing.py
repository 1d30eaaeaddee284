"""Mixing sources to target weights.

Each document gets a hash-random key; inside its source, documents are taken in key order, in whole
epochs and then up to the exact remaining budget. Prefix sums are distributed: sizes are summed per
(source, leading key bits), the sums are accumulated per source, and only the one slice of keys that
holds the cut is sorted. A source of any size is thus split over all tasks, and no text is shuffled.

Targets: sources in code-point order (null last) weigh 5, 2, 1, repeating, and share a total; a target
stops at `most_epochs` times its source's size and the excess is shared again by weight. This is one
water level, found from running sums over a table with one row per source.

Defined cases: null text has size 0; rows with the same id and text share a key and, at the cut, share
the rest evenly (rounded down); a source of size 0 takes nothing; extra columns are kept by `mixed`, whatever
their names; an empty table gives no rows. Keys depend on id and text alone, so reruns agree."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window, functions as F

from chunkspark.session import materialise

WORD = r"[^\x20\x09-\x0D]+"
WEIGHTS = (5, 2, 1)
SLICES = 12
#: One small row per source: up to this many are broadcast, more are joined by shuffle.
BROADCAST_SOURCES = 100_000


def n_words(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def _key() -> Column:
    return F.xxhash64("doc_id", "text").bitwiseAND(F.lit((1 << 63) - 1))


def _targets(sized: DataFrame, weights: tuple[int, ...], most_epochs: int) -> DataFrame:
    """(source, source_size, target, epochs, rest) per source."""
    by = sized.groupBy("source").agg(F.sum("size").alias("source_size"))
    order = Window.orderBy(F.col("source").asc_nulls_last())
    weigh = F.element_at(F.array(*map(F.lit, weights)), (F.pmod(F.row_number().over(order) - 1, F.lit(len(weights))) + 1).cast("int"))
    held = by.withColumn("weight", weigh).withColumn("cap", F.col("source_size") * most_epochs)
    held = held.withColumn("ratio", F.col("cap") / F.col("weight")).withColumn("total", F.sum("source_size").over(Window.partitionBy(F.lit(0))))
    up = Window.partitionBy(F.lit(0)).orderBy("ratio", F.col("source").asc_nulls_last())
    capped = F.coalesce(F.sum("cap").over(up.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    rest = F.sum("weight").over(up.rowsBetween(0, Window.unboundedFollowing))
    level = held.withColumn("level", (F.col("total") - capped) / rest)
    level = level.withColumn("level", F.max(F.when(F.col("level") <= F.col("ratio"), F.col("level"))).over(Window.partitionBy(F.lit(0))))
    target = F.least(F.col("cap").cast("double"), F.coalesce(F.col("weight") * F.col("level"), F.col("cap").cast("double")))
    return (
        level.withColumn("target", target)
        .withColumn("epochs", F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0)))
        .select("source", "source_size", "target", "epochs", (F.floor("target") - F.col("epochs") * F.col("source_size")).alias("rest"))
    )


def plan(sized: DataFrame, weights: tuple[int, ...] = WEIGHTS, most_epochs: int = 3) -> DataFrame:
    """(source, source_size, target, epochs, cut_key, cut_words, cut_rows) per source.
    sized: source, key, size."""
    goal = _targets(sized, weights, most_epochs)
    piece = F.shiftright("key", 63 - SLICES).alias("slice")
    sums = sized.groupBy("source", piece).agg(F.sum("size").alias("held"))
    run = Window.partitionBy("source")
    before = lambda by: F.sum("held").over(run.orderBy(by)) - F.col("held")
    at = (F.col("before") <= F.col("rest")) & (F.col("before") + F.col("held") > F.col("rest"))
    g = F.broadcast(goal) if goal.count() <= BROADCAST_SOURCES else goal
    hit = (
        sums.withColumn("before", before("slice"))
        .withColumnRenamed("source", "s")
        .join(g, F.col("s").eqNullSafe(F.col("source")))
        .filter(at)
        .select("s", F.col("slice").alias("cut_slice"), (F.col("rest") - F.col("before")).alias("rest"))
    )
    near = sized.select("source", "key", "size", piece).join(F.broadcast(hit) if g is not goal else hit, F.col("source").eqNullSafe(F.col("s")) & (F.col("slice") == F.col("cut_slice")))
    cut = (
        near.groupBy("source", "rest", "key")
        .agg(F.sum("size").alias("held"), F.count("*").alias("cut_rows"))
        .withColumn("before", before("key"))
        .filter(at)
        .select(F.col("source").alias("s"), F.col("key").alias("cut_key"), (F.col("rest") - F.col("before")).alias("cut_words"), "cut_rows")
    )
    return goal.drop("rest").join(cut, F.col("source").eqNullSafe(F.col("s")), "left").drop("s")


def _taken(key: Column) -> Column:
    part = F.when(key < F.col("cut_key"), F.col("size")).when(key == F.col("cut_key"), F.floor(F.col("cut_words") / F.col("cut_rows"))).otherwise(F.lit(0))
    return (F.col("size") * F.col("epochs") + F.coalesce(part, F.lit(0))).cast("long")


def _joined(rows: DataFrame, sized: DataFrame, weights: tuple[int, ...], most_epochs: int) -> DataFrame:
    goal = materialise(plan(sized, weights, most_epochs).withColumnRenamed("source", "mix_source"), "mix")
    return rows.join(F.broadcast(goal) if goal.count() <= BROADCAST_SOURCES else goal, F.col("source").eqNullSafe(F.col("mix_source"))).drop("mix_source")


def _sized(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", F.col("source").cast("string").alias("source"), _key().alias("key"), n_words(F.col("text")).alias("size"))


def shares(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, most_epochs: int = 3) -> DataFrame:
    """(doc_id, size, source_size, target, taken, source, key) per row of docs."""
    sized = materialise(_sized(docs), "sizes")
    return _joined(sized, sized, weights, most_epochs).select("doc_id", "size", "source_size", "target", _taken(F.col("key")).alias("taken"), "source", "key")


def mixed(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, most_epochs: int = 3) -> DataFrame:
    """The mixture itself, with the columns of docs: a document is repeated for each epoch, and the one at
    its source's cut is shortened to the words that the budget still holds (n_chars then follows). A row
    travels as one struct, so no column of docs can clash with the operator's own."""
    sized = materialise(_sized(docs), "sizes")
    held = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), F.col("source").cast("string").alias("source"), _key().alias("key"), n_words(F.col("text")).alias("size"))
    rows = _joined(held, sized, weights, most_epochs).select("row", "size", _taken(F.col("key")).alias("taken")).filter("taken > 0")
    rows = rows.withColumn("copy", F.explode(F.sequence(F.lit(1), F.ceil(F.col("taken") / F.col("size")))))
    left = F.least(F.col("size"), F.col("taken") - (F.col("copy") - 1) * F.col("size"))
    cut = F.concat_ws("", F.slice(F.regexp_extract_all("row.text", F.lit(f"[\\x20\\x09-\\x0D]*{WORD}"), F.lit(0)), F.lit(1), left.cast("int")))
    rows = rows.select("row", (left < F.col("size")).alias("short"), F.when(left < F.col("size"), cut).otherwise(F.col("row.text")).alias("text"))

    def shown(c: str) -> Column:
        own = F.col("row").getField(c)
        if c == "text":
            own = F.col("text")
        elif c == "n_chars":
            own = F.when(F.col("short"), F.length("text").cast(docs.schema[c].dataType)).otherwise(own)
        return own.alias(c)

    return rows.select(*map(shown, docs.columns))
