"""Deduplication, partitions, reconciliation, index, store, streams and SQL on small inputs."""

from __future__ import annotations

import hashlib
import random

import pytest
from hypothesis import given, settings, strategies as st
from pyspark.sql import functions as F

from chunkspark.operators import chunking, compress, dedup, index, jobs, metrics, partitioning, policy, reconcile
from chunkspark.operators.store import Store
from chunkspark.params import TEST, CompressConfig, IndexConfig, JobConfig, PartitionPlan, PolicyConfig, ReconcileConfig, StoreConfig
from chunkspark.plans import sqlapi
from chunkspark.session import materialise
from chunkspark.sources import corpora
from chunkspark.streaming import jobs as stream


def key(name) -> bytes:
    return hashlib.sha256(str(name).encode()).digest()


@pytest.fixture(scope="module")
def chunks(spark, sf):
    return materialise(chunking.regression(corpora.doc(spark, sf), TEST), "chunks")


@pytest.fixture(scope="module")
def three(spark):
    """Partitions 1 {a,b,c}, 2 {b,d}, 3 {a,d,e}."""
    rows = [(p, key(c), i, 10) for i, (p, c) in enumerate([("1", "a"), ("1", "b"), ("1", "c"), ("2", "b"), ("2", "d"), ("3", "a"), ("3", "d"), ("3", "e")])]
    return spark.createDataFrame(rows, "partition string, hash binary, loc long, len int")


NAMES = {key(c): c for c in "abcde"}


def log_of(df):
    return sorted((f"{r['dup_partition']}.{NAMES[bytes(r['hash'])]}", f"{r['keep_partition']}.{NAMES[bytes(r['hash'])]}") for r in df.collect())


WHOLE = [("2.b", "1.b"), ("3.a", "1.a"), ("3.d", "2.d")]


@pytest.mark.parametrize("config", [ReconcileConfig(), *(ReconcileConfig(strategy=s, group=g) for s in ("iterative_hash", "sort_merge") for g in (1, 2, 3))])
def test_every_strategy_gives_the_same_log(three, config):
    log = materialise(reconcile.reconcile(three, config), "log")
    assert log_of(log) == WHOLE
    left = reconcile.survivors(three, log)
    assert metrics.is_unique(left) and left.count() == 5


def test_selective_and_deferred(three):
    assert log_of(reconcile.selective(three, ["1", "2"])) == WHOLE[:1]
    assert reconcile.survivors(three, reconcile.selective(three, ["1", "2"])).count() == 7
    now, later = reconcile.deferred(three, ["1", "2"])
    assert sorted(log_of(now) + log_of(later)) == WHOLE
    pair = reconcile.pair(three.filter("partition = '1'"), three.filter("partition = '2'"))
    assert log_of(pair) == WHOLE[:1]


def test_passes_follow_the_memory_limit():
    sizes = [(str(i), 10) for i in range(6)]
    assert len(reconcile.groups(sizes, ReconcileConfig(group=2))) == 3
    assert len(reconcile.groups(sizes, ReconcileConfig(ram_limit=180, entry_bytes=6))) == 2


def test_join_hints_reach_the_plan(spark, three):
    big = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        a, b = three.filter("partition = '1'"), three.filter("partition = '2'")
        for hint, node in (("shuffle_hash", "ShuffledHashJoin"), ("merge", "SortMergeJoin")):
            assert node in reconcile.pair(a, b, hint)._jdf.queryExecution().toString()
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", big)


def test_metadata_plans_stay_narrow(spark, sf, chunks):
    plan = dedup.unique(chunks)._jdf.queryExecution().toString()
    assert plan.count("Exchange") <= 2 and "SortAggregate" not in plan.split("== Physical Plan ==")[1]
    listing = corpora.doc(spark, sf).select("file_id", "server")._jdf.queryExecution().toString()
    assert "ReadSchema: struct<doc_id:bigint,source:string>" in listing
    old = policy.candidates(corpora.doc(spark, sf).withColumn("modified_at", F.lit("2020-01-01").cast("timestamp")), PolicyConfig(include_types=("en",)), F.lit("2024-01-31").cast("timestamp"))
    assert "EqualTo(lang,en)" in old._jdf.queryExecution().toString()


def test_partition_plans(chunks):
    rows = [(r["perm"], r["temp"], r["n_chunks"]) for r in partitioning.stats(chunks, PartitionPlan(count=3)).collect()]
    bins = partitioning.pack(rows, PartitionPlan(count=3))
    assert len({b.partition for b in bins}) == 3 and len(bins) == len(rows)


@settings(max_examples=100, deadline=None)
@given(st.dictionaries(st.tuples(st.sampled_from("abc"), st.sampled_from("xyz")), st.integers(1, 500), min_size=1), st.integers(2, 300))
def test_packing_keeps_the_limit(sizes, most):
    plan = PartitionPlan(ram_limit=most * 6)
    bins = partitioning.pack([(*k, n) for k, n in sizes.items()], plan)
    load: dict[str, int] = {}
    for b in bins:
        load[b.partition] = load.get(b.partition, 0) + b.n_chunks
    assert max(load.values()) <= most
    assert {(b.perm, b.temp) for b in bins} == set(sizes)


def test_assignment_keeps_every_chunk(chunks):
    n = chunks.select("hash").distinct().count()
    part = partitioning.assign(chunks, PartitionPlan(ram_limit=max(6, n // 10 * 6)))
    assert part.count() == chunks.count()
    memory = partitioning.index_memory(partitioning.within(part), 6)
    assert memory.agg(F.max("index_bytes")).first()[0] <= n // 10 * 6 * 1.2
    one = partitioning.within(chunks.withColumn("partition", F.lit("all")))
    assert one.count() == n


@pytest.mark.parametrize("config", [IndexConfig(kind="full"), IndexConfig(), IndexConfig(prefetch=1, cache_entries=1, write_batch=1), IndexConfig(write_batch=7, bucket_slots=2, max_kicks=3)])
def test_indexes_classify_alike(config):
    rng = random.Random(4)
    stream_ = [key(rng.randrange(4000)) for _ in range(12000)]
    ix, seen = index.make(config), set()
    for k in stream_:
        assert ix.lookup(k) == (k in seen)
        seen.add(k)
    assert len(ix) == len(seen) and ix.count.duplicates == len(stream_) - len(seen)


def test_prefetch_saves_reads():
    keys = [key(i) for i in range(5)]
    far, near = index.CompactIndex(IndexConfig(write_batch=1, prefetch=5, cache_entries=5)), index.CompactIndex(IndexConfig(write_batch=1, prefetch=1, cache_entries=1))
    for ix in (far, near):
        assert [ix.lookup(k) for k in keys + keys] == [False] * 5 + [True] * 5
    assert far.count.disk_reads - far.count.false_reads == 1
    assert near.count.disk_reads - near.count.false_reads == 5


def test_memory_model_ratios(chunks):
    rows = {r["config"]: r for r in index.memory_model(partitioning.by_column(chunks, "file_type")).collect()}
    assert rows["full/1"]["index_bytes"] == 8 * rows["compact/1"]["index_bytes"]
    parts = rows["compact/4"]
    assert parts["peak_bytes"] < rows["compact/1"]["peak_bytes"]


def test_replay_equals_set_based(chunks):
    part = chunks.withColumn("partition", F.lit("0"))
    r = index.replay(part, IndexConfig()).first()
    assert (r["lookups"], r["entries"]) == (chunks.count(), chunks.select("hash").distinct().count())
    assert index.classified(part, IndexConfig()).filter("is_new").count() == r["entries"]


@pytest.mark.parametrize("codec", [None, "zlib", "zstd"])
def test_compression_round_trip(spark, codec):
    rows = spark.createDataFrame([(1, b"a" * 1000), (2, b""), (3, None), (4, bytes(range(256)))], "id int, payload binary")
    packed = compress.encode(rows, CompressConfig(codec=codec, level=3))
    back = {r["id"]: r["payload"] for r in compress.decode(packed).collect()}
    assert {k: None if v is None else bytes(v) for k, v in back.items()} == {1: b"a" * 1000, 2: b"", 3: None, 4: bytes(range(256))}
    kinds = {r["id"]: r["codec"] for r in packed.collect()}
    assert kinds[4] == "raw" and kinds[1] == (codec or "raw")


@pytest.fixture()
def store(spark, tmp_path):
    files = spark.createDataFrame([(f"f{i}", "s", "t", random.Random(i % 3).randbytes(3000) + bytes([i])) for i in range(6)], "file_id string, server string, file_type string, content binary")
    s = Store(spark, StoreConfig(root=str(tmp_path / "store"), container_bytes=2000, min_live_ratio=1.0))
    s.ingest(files, chunking.regression(files, TEST))
    return s, files


def contents(df):
    return {r["file_id"]: bytes(r["content"]) for r in df.collect()}


def test_store_reads_back(store):
    s, files = store
    want = contents(files)
    assert contents(s.materialize()) == want
    asked = s.spark.createDataFrame([("f0", 100, 700), ("f4", 2990, 50)], "file_id string, `from` long, size long")
    assert contents(s.read_range(asked)) == {"f0": want["f0"][100:800], "f4": want["f4"][2990:3040]}
    assert s.table("containers").count() == s.table("stubs").select("hash").distinct().count()
    assert s.scrub().count() == 0


def test_writes_collect_compact_and_dedup_again(store):
    s, files = store
    want = contents(files)
    before = s.table("containers").count()
    s.write_range(s.spark.createDataFrame([("f0", 10, b"hello", 1), ("f0", 12, b"LL", 2), ("f1", 0, bytes(3001), 3)], "file_id string, off long, bytes binary, write_seq long"))
    want["f0"] = want["f0"][:10] + b"heLLo" + want["f0"][15:]
    want["f1"] = bytes(3001)
    assert s.table("containers").count() == before
    assert contents(s.materialize()) == want
    assert s.dirty_blocks(100).filter("file_id = 'f0'").first()["n_dirty"] == 1
    # f4 still refers to what f1 shared with it; only the last chunk of f1 was its own.
    assert s.orphans().count() >= 1
    orphans = s.orphans().count()
    s.compact()
    assert s.table("containers").count() == before - orphans
    assert s.locate(s.table("containers")).filter("poffset > voffset").count() == 0
    assert contents(s.materialize(s.spark.createDataFrame([("f0",), ("f2",)], "file_id string"))) == {k: want[k] for k in ("f0", "f2")}
    jobs.rededup(s, TEST, files.select("file_id", "server", "file_type"))
    assert s.table("extents").count() == 0
    assert contents(s.materialize()) == want


def test_scrub_finds_and_repairs(store):
    s, files = store
    bad = s.table("containers").orderBy("container_id", "voffset").limit(1).select("container_id", "voffset", F.lit(True).alias("bad"))
    hurt = s.table("containers").join(bad, ["container_id", "voffset"], "left").withColumn("payload", F.when(F.col("bad"), F.encode(F.lit("broken"), "UTF-8")).otherwise(F.col("payload"))).drop("bad")
    s.commit(put={"containers": materialise(hurt, "hurt")})
    found = s.scrub().collect()
    assert [r["kind"] for r in found] == ["damaged"]
    assert s.repair(files, chunking.regression(files, TEST)) == 1
    assert s.scrub().count() == 0
    lost = s.table("containers").join(bad, ["container_id", "voffset"], "left_anti")
    s.commit(put={"containers": materialise(lost, "lost")})
    assert {r["kind"] for r in s.scrub().collect()} == {"dangling"}


def test_an_unnamed_version_is_invisible(store):
    s, files = store
    s.spark.range(3).write.parquet(f"{s.config.root}/data/v99/containers")
    assert s.tables()[0] == 1 and contents(s.materialize()) == contents(files)


def test_a_cycle_of_jobs(spark, sf, tmp_path):
    files = corpora.timed(corpora.doc(spark, sf), corpora.trace(spark, sf, 200))
    s = Store(spark, StoreConfig(root=str(tmp_path / "cycle")))
    done = jobs.run_cycle(s, files, TEST, PolicyConfig(), F.lit("2024-01-31").cast("timestamp"))
    assert {r["job"]: r["result"] for r in done.collect()}["scrub"] == 0
    kept = policy.candidates(files, PolicyConfig(), F.lit("2024-01-31").cast("timestamp"))
    assert jobs.progress(s).first()["files"] == kept.filter("n_bytes > 0").count()


@pytest.mark.parametrize("inline", [False, True])
def test_stream_equals_batch(spark, sf, tmp_path, inline):
    files = corpora.doc(spark, sf).select("file_id", "server", "file_type", "content")
    files.repartition(6).write.parquet(str(tmp_path / "in"))
    each = stream.inline(str(tmp_path / "out"), str(tmp_path / "h"), TEST) if inline else stream.post_processor(str(tmp_path / "h"), TEST)
    source = stream.arrivals(spark, str(tmp_path / "in"), "file_id string, server string, file_type string, content binary", JobConfig(max_files_per_trigger=2))
    stream.run_once(source, each, str(tmp_path / "c"))
    got = {bytes(r["hash"]) for r in stream.known(spark, str(tmp_path / "h")).collect()}
    want = {bytes(r["hash"]) for r in chunking.regression(files, TEST).select("hash").distinct().collect()}
    assert got == want and stream.known(spark, str(tmp_path / "h")).count() == len(want)
    each(files.limit(10), 0)  # a batch that is run again replaces its own output
    assert stream.known(spark, str(tmp_path / "h")).groupBy("hash").count().filter("count > 1").count() == 0


def test_stream_windows_count_each_event(spark, sf, tmp_path):
    ev = corpora.trace(spark, sf, 200).select("ts", "file_no", F.lit(1).cast("long").alias("n_bytes"))
    ev.coalesce(1).write.parquet(str(tmp_path / "ev"))
    source = spark.readStream.schema(ev.schema).parquet(str(tmp_path / "ev"))
    for name, df in (("w", stream.ingest_windows(source, "1 day")), ("s", stream.access_bursts(source))):
        q = df.writeStream.format("memory").queryName(f"m_{name}").outputMode("complete" if name == "w" else "append").trigger(availableNow=True).start()
        q.awaitTermination()
    assert spark.table("m_w").agg(F.sum("n_events")).first()[0] == ev.count()
    assert 0 < spark.table("m_s").agg(F.sum("n_events")).first()[0] <= ev.count()


def test_sql_functions(spark):
    sqlapi.register(spark)
    spark.sql("SELECT 1 AS id, encode(repeat('some text, ', 300), 'UTF-8') AS content").createOrReplaceTempView("one_file")
    rows = spark.sql("SELECT c.* FROM one_file, LATERAL chunk_regression(content, 8, 128, 512, 4) c").collect()
    assert sum(r["len"] for r in rows) == 3300
    assert spark.sql("SELECT sum(c.len) AS n FROM one_file, LATERAL chunk_fixed(content, 100) c").first()["n"] == 3300
    assert round(spark.sql("SELECT forced_probability(16, 1, 131072, 0) AS p").first()["p"], 4) == 0.0183


def test_registry_has_sql_for_what_sql_can_say():
    import __spark_entry__ as entry

    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert len(entry.oracle_sql()) > 50
