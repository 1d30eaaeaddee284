"""Queries of the pipeline operators, with production parameters, each over its whole table."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from chunkspark.llm import chat, decontaminate, fingerprint, html_text, lang_id, mixing, near_dup, quality, token_count, token_files


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def tokenizer_file(name: str) -> str:
    from chunkspark import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def op1_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    out = quality.bucket(F.col("doc_id"), 3) == 1
    trees = quality.train(docs, _table(spark, sf_dir, "labels").filter(~out))
    scored = quality.score(docs, trees)
    return scored.select("doc_id", out.alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op2_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    said = "</s>[INST] ok [/INST]"
    turns = _table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    more = spark.createDataFrame([(-1, 0, "user", said), (-1, 1, "assistant", said)], turns.schema)
    return chat.digest(chat.expand(turns.unionByName(more)))


def op3_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.shares(_table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def op4_html(spark: SparkSession, sf_dir: str) -> DataFrame:
    text = html_text.extract(_table(spark, sf_dir, "pages"))
    return text.select("page_id", "url", "text", F.length("text").cast("long").alias("n_chars"))


def op5_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dup.near_duplicates(_table(spark, sf_dir, "documents"), words=3, over=85, under=100)


def op6_edits() -> Column:
    """Fixed edits of a text: a word put in its middle, 20 characters dropped at a quarter, its end replaced."""
    n = F.coalesce(F.length("text"), F.lit(0)).cast("long")
    places = ((F.floor(n / 2), 0, " edited"), (F.floor(n / 4), 20, ""), (F.greatest(F.lit(0), n - 30), 10, "in the end, "))
    return F.array(*[F.struct(at.cast("long").alias("at"), F.lit(drop).cast("long").alias("drop"), F.lit(put).alias("put")) for at, drop, put in places])


def op6_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from chunkspark import _tokenizer_assets

    return token_count.recounted(_table(spark, sf_dir, "documents"), tokenizer_file("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN, op6_edits())


def op7_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    hit = decontaminate.contamination(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"))
    n_hit = F.aggregate("spans", F.lit(0).cast("long"), lambda n, s: n + s["end"] - s["begin"])
    return hit.select(
        "doc_id", "n_words", n_hit.alias("n_hit"), F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), (n_hit > 0).alias("contaminated"),
    )


def op8_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    return token_files.read(token_files.write(docs, tokenizer_file("word_bpe_49k.json"), token_files.folder_for(docs)))


def op9_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    out = quality.bucket(F.col("doc_id"), 4) == 2
    found = lang_id.predict(docs, lang_id.train(docs.filter(~out)))
    return found.select("doc_id", out.alias("held_out"), "lang_pred", "score")


def op10_fingerprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprint.fingerprints(_table(spark, sf_dir, "documents"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    every = (op1_quality, op2_chat, op3_mixing, op4_html, op5_minhash, op6_token_counts, op7_decontaminate, op8_token_files, op9_language, op10_fingerprint, pipeline)
    return {f.__name__: f for f in every}


_ESC = "replace(replace(replace(replace(replace(replace(replace({}, '\\', '\\\\'), '<s>', '<\\s>'), '</s>', '<\\/s>'), '[INST]', '[\\INST]'), '[/INST]', '[\\/INST]'), '<<SYS>>', '<\\<SYS>>'), '<</SYS>>', '<\\</SYS>>')"

OP2 = f"""
WITH turns AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -1, 0, 'user', '</s>[INST] ok [/INST]'
  UNION ALL SELECT -1, 1, 'assistant', '</s>[INST] ok [/INST]'
), shown AS (
  SELECT *, 8 + length(replace({_ESC.format('role')}, chr(10), '\\' || chr(10))) + length({_ESC.format('text')}) AS n,
    row_number() OVER w AS i, count(*) OVER (PARTITION BY conv_id) AS m
  FROM turns WINDOW w AS (PARTITION BY conv_id ORDER BY turn NULLS FIRST, role, text)
), summed AS (
  SELECT *, sum(n) OVER (PARTITION BY conv_id ORDER BY i) AS prefix FROM shown
)
SELECT conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY i)) AS turns_sha256,
  sum(CASE WHEN role = 'assistant' THEN length(text) ELSE 0 END)::BIGINT AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY i) FILTER (WHERE role = 'assistant'), '')) AS loss_sha256,
  sum(CASE WHEN role = 'assistant' OR i = m THEN prefix ELSE 0 END)::BIGINT AS formatted_chars
FROM summed GROUP BY conv_id
"""

OP5 = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS t FROM documents
), sets AS (
  SELECT doc_id, CASE WHEN len(t) = 0 THEN [] WHEN len(t) < 3 THEN [array_to_string(t, ' ')]
    ELSE list_distinct(list_transform(range(1, len(t) - 1), lambda i: t[i] || ' ' || t[i + 1] || ' ' || t[i + 2])) END AS s FROM w
), posts AS (SELECT doc_id, len(s) AS n, unnest(s) AS g FROM sets
), links AS (
  SELECT a.doc_id AS u, b.doc_id AS v FROM posts a JOIN posts b ON a.g = b.g AND a.doc_id <> b.doc_id
  GROUP BY a.doc_id, b.doc_id, a.n, b.n HAVING 100 * count(*) >= 85 * (a.n + b.n - count(*))
), reach AS (
  SELECT doc_id AS u, doc_id AS v FROM sets UNION SELECT r.u, l.v FROM reach r JOIN links l ON r.v = l.u
), least AS (SELECT u, min(v) AS c FROM reach GROUP BY u)
SELECT doc_id, len(s)::BIGINT AS n_shingles, c AS component_id, doc_id = c AS kept FROM sets JOIN least ON u = doc_id
"""

OP7 = r"""
WITH fold AS (
  SELECT 0 AS kind, doc_id AS id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS t FROM documents
  UNION ALL
  SELECT 1, item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') FROM benchmark
), sized AS (SELECT *, least(10, len(t)) AS k FROM fold WHERE kind = 1 AND len(t) > 0
), windows AS (
  SELECT DISTINCT id AS item, k, unnest(list_transform(range(1, len(t) - k + 2), lambda i: array_to_string(t[i:i + k - 1], ' '))) AS g FROM sized
), places AS (
  SELECT f.id, ks.k, unnest(list_transform(range(1, len(t) - ks.k + 2), lambda i: {'p': i, 'g': array_to_string(t[i:i + ks.k - 1], ' ')})) AS x
  FROM fold f, (SELECT DISTINCT k FROM windows) ks WHERE kind = 0 AND len(t) >= ks.k
), found AS (SELECT p.id, p.k, p.x.p AS p, item FROM places p JOIN windows w ON w.k = p.k AND w.g = p.x.g
), words AS (SELECT id, count(DISTINCT q) AS n FROM (SELECT id, unnest(range(p, p + k)) AS q FROM found) GROUP BY id
), items AS (SELECT id, count(*) AS n, string_agg(item::VARCHAR, ',' ORDER BY item::VARCHAR) AS named FROM (SELECT DISTINCT id, item FROM found) GROUP BY id)
SELECT f.id AS doc_id, len(t)::BIGINT AS n_words, coalesce(words.n, 0)::BIGINT AS n_hit, coalesce(items.n, 0)::BIGINT AS n_items,
  sha256(coalesce(named, '')) AS items_sha256, coalesce(words.n, 0) > 0 AS contaminated
FROM fold f LEFT JOIN words ON words.id = f.id LEFT JOIN items ON items.id = f.id WHERE kind = 0
"""


def oracle_sql() -> dict[str, str]:
    return {"op2_chat": OP2, "op5_minhash": OP5, "op7_decontaminate": OP7}
