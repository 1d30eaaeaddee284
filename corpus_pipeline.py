"""A training corpus from documents, stage by stage. Each stage takes (spark, docs, sf_dir); its result is
written as Parquet and read again as the next one's docs.

Defined cases, for every stage: null and empty texts are documents like others (quality scores them, they have no
shingles, no benchmark words and no size, so the mixture takes none of them); null ids are kept apart from each other and
never linked; repeated rows go in and out one by one, but for the near-duplicate stage, which keeps one; columns beyond those of
documents, whatever their names, pass through unchanged; an empty table gives an empty one."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from chunkspark.llm import decontaminate, mixing, near_dup, quality, token_files
from chunkspark.llm.queries import tokenizer_file
from chunkspark.session import discard, materialise

#: SQL can't express boosted trees or a tokenizer.
ORACLE_SQL = None


def good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier accepts. It learns from all labels of the corpus."""
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    return quality.passing(docs, quality.train(docs, labels))


def distinct(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates (five-word shingles, similarity 0.8): the smallest id.
    Of rows that repeat an id with the same text, one stays; with different texts, each is a document of its own."""
    again = docs.groupBy("doc_id").count().filter("count > 1 and doc_id is not null").select("doc_id")
    again = materialise(again, "repeated")
    if again.isEmpty():
        gone = near_dup.near_duplicates(docs, words=5, over=80, under=100).filter(~F.col("kept")).select("doc_id").distinct()
        return docs.join(gone, "doc_id", "left_anti").select(*docs.columns)
    once = docs.join(again, "doc_id", "left_semi").dropDuplicates(["doc_id", "text"])
    rows = docs.join(again, "doc_id", "left_anti").unionByName(once).select(*docs.columns)
    rows = materialise(rows.withColumn("_row", F.when(F.col("doc_id").isNotNull(), F.monotonically_increasing_id())), "rows")
    found = near_dup.near_duplicates(rows.select(F.col("_row").alias("doc_id"), "text"), words=5, over=80, under=100)
    found = found.filter("doc_id is not null").select(F.col("doc_id").alias("_row"), "component_id").join(rows.select("_row", "doc_id"), "_row")
    first = found.groupBy("component_id").agg(F.min(F.struct("doc_id", "_row"))["_row"].alias("_row")).select("_row")
    return rows.join(first, "_row", "left_semi").unionByName(rows.filter("_row is null")).select(*docs.columns)


def unseen(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a passage of the benchmark."""
    return decontaminate.clean(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources brought to their target weights."""
    return mixing.mixed(docs)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token files of the corpus, read back."""
    return token_files.read(token_files.write(docs, tokenizer_file("word_bpe_49k.json"), token_files.folder_for(docs)))


STAGES = [
    ("quality classifier", good),
    ("MinHash near-dedup", distinct),
    ("benchmark decontamination", unseen),
    ("mixing sources to target weights", mix),
    ("token-ID / binary output", tokens),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        before, docs = docs, materialise(stage(spark, docs, sf_dir), name.split()[0].lower())
        discard(before)  # a stage reads its predecessor's table alone
    return STAGES[-1][1](spark, docs, sf_dir)
