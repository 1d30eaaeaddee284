"""The given tables read as corpora of files (T1: file_id, server, file_type, path, content, n_bytes).

Every builder is a projection or one grouped aggregate over a pruned Parquet scan."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, functions as F

EPOCH = "2023-12-01 00:00:00"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _files(df: DataFrame, file_id: Column, server: Column, kind: Column, path: Column, content: Column) -> DataFrame:
    return df.select(file_id.alias("file_id"), server.alias("server"), kind.alias("file_type"), path.alias("path"), content.alias("content")).withColumn("n_bytes", F.octet_length("content").cast("long"))


def _named(prefix: str, column: str) -> Column:
    return F.concat(F.lit(prefix), F.col(column).cast("string"))


def _utf8(column: str) -> Column:
    return F.encode(F.col(column), "UTF-8")


def doc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One file per document; its source is the server, its language the type."""
    df = table(spark, sf_dir, "documents").select("doc_id", "text", "lang", "source")
    return _files(df, _named("doc:", "doc_id"), F.col("source"), F.col("lang"), F.concat_ws("/", "source", "lang", "doc_id"), _utf8("text"))


def page(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One file per web page; its host is the server."""
    df = table(spark, sf_dir, "pages")
    return _files(df, _named("page:", "page_id"), F.parse_url("url", F.lit("HOST")), F.lit("html"), F.col("url"), _utf8("html"))


def chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One file per conversation: `role: text` lines in turn order."""
    line = F.concat(F.coalesce("role", F.lit("")), F.lit(": "), F.coalesce("text", F.lit("")), F.lit("\n"))
    turns = F.sort_array(F.collect_list(F.struct("turn", line.alias("line"))))
    df = table(spark, sf_dir, "conversations").groupBy("conv_id").agg(F.concat_ws("", F.transform(turns, lambda t: t["line"])).alias("text"))
    return _files(df, _named("chat:", "conv_id"), F.lit("chat"), F.lit("chat"), _named("chat/", "conv_id"), _utf8("text"))


def bench(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One file per benchmark passage."""
    df = table(spark, sf_dir, "benchmark")
    return _files(df, _named("bench:", "item_id"), F.lit("bench"), F.lit("bench"), _named("bench/", "item_id"), _utf8("text"))


def vec(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One file per embedding: its numbers as text bytes (hardly compressible, hardly repeated)."""
    df = table(spark, sf_dir, "embeddings").select("vec_id", F.concat_ws("", F.transform("embedding", lambda x: F.hex(F.round(x * F.lit(2147483647.0)).cast("long")))).alias("hex"))
    df = df.select("vec_id", F.encode("hex", "UTF-8").alias("content"))
    return _files(df, _named("vec:", "vec_id"), F.lit("vec"), F.lit("vec"), _named("vec/", "vec_id"), F.col("content"))


def archive(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One large file per source: its texts in id order. An archive is one cell, so this suits sources up
    to some hundred MB; larger files come as blocks (sources.blocks)."""
    texts = F.transform(F.sort_array(F.collect_list(F.struct("doc_id", "text"))), lambda t: t["text"])
    df = table(spark, sf_dir, "documents").groupBy("source").agg(F.concat_ws("", texts).alias("text"))
    return _files(df, _named("arc:", "source"), F.col("source"), F.lit("archive"), _named("archive/", "source"), _utf8("text"))


def rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One file per month of shipped order lines, as comma-separated text."""
    df = table(spark, sf_dir, "lineitem").select(
        F.date_format("l_shipdate", "yyyy-MM").alias("month"), "l_orderkey", "l_linenumber",
        F.concat_ws(",", F.col("l_orderkey").cast("string"), F.col("l_linenumber").cast("string"), F.col("l_partkey").cast("string"), F.col("l_suppkey").cast("string"), F.col("l_quantity").cast("int").cast("string")).alias("line"),
    )
    lines = F.transform(F.sort_array(F.collect_list(F.struct("l_orderkey", "l_linenumber", "line"))), lambda t: t["line"])
    df = df.groupBy("month").agg(F.concat_ws("\n", lines).alias("text"))
    return _files(df, _named("rows:", "month"), F.lit("rows"), F.lit("csv"), _named("rows/", "month"), _utf8("text"))


def rand(spark: SparkSession, n_files: int, file_bytes: int, seed: str = "rand") -> DataFrame:
    """Files of deterministic random bytes: SHA-256 of seed, file and block number, one after another."""
    blocks = F.transform(F.sequence(F.lit(0), F.lit(-(-file_bytes // 32) - 1)), lambda i: F.sha2(F.concat_ws(":", F.lit(seed), F.col("id").cast("string"), i.cast("string")), 256))
    df = spark.range(n_files).select("id", F.unhex(F.concat_ws("", blocks)).alias("content"))
    return _files(df, _named("rand:", "id"), F.lit("rand"), F.lit("rand"), _named("rand/", "id"), F.substring("content", 1, file_bytes))


BUILDERS = {"doc": doc, "page": page, "chat": chat, "bench": bench, "vec": vec, "archive": archive, "rows": rows}


def build(spark: SparkSession, sf_dir: str, *names: str) -> DataFrame:
    """The union of corpora."""
    out = None
    for name in names:
        part = BUILDERS[name](spark, sf_dir)
        out = part if out is None else out.unionByName(part)
    if out is None:
        raise ValueError("names: give one corpus at least")
    return out


def trace(spark: SparkSession, sf_dir: str, n_files: int) -> DataFrame:
    """(event_id, ts, file_no, op): purchases write, views, clicks and signups read, errors are dropped."""
    ev = table(spark, sf_dir, "events").filter("event_type <> 'error'")
    op = F.when(F.col("event_type") == "purchase", F.lit("write")).otherwise(F.lit("read"))
    return ev.select("event_id", F.col("ts").cast("timestamp").alias("ts"), F.pmod("event_id", F.lit(n_files)).alias("file_no"), op.alias("op"))


def timed(files: DataFrame, accesses: DataFrame) -> DataFrame:
    """files with modified_at and last_access from a trace (file number = the number in file_id)."""
    seen = accesses.groupBy("file_no").agg(F.max(F.when(F.col("op") == "write", F.col("ts"))).alias("modified_at"), F.max("ts").alias("last_access"))
    at = F.substring_index("file_id", ":", -1).cast("long")
    return files.join(seen, at == F.col("file_no"), "left").drop("file_no").withColumn("modified_at", F.coalesce("modified_at", F.lit(EPOCH).cast("timestamp")))
