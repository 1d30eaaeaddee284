"""Plans and jobs that must not grow with the whole store, and parts of the engine that no query reaches."""

from __future__ import annotations

import random
import time

import numpy as np
import pytest
from pyspark.sql import functions as F

from chunkspark.functions import cutwalk
from chunkspark.operators import chunking, dedup, index, jobs, partitioning, reconcile
from chunkspark.operators.store import BIN, Store
from chunkspark.params import TEST, IndexConfig, PartitionPlan, PolicyConfig, StoreConfig
from chunkspark.session import discard, materialise, release
from chunkspark.sources import blocks, corpora, sinks
from chunkspark.streaming import jobs as stream

FILES = "file_id string, server string, file_type string, content binary"


def filled(spark, root, n=60, **config):
    files = spark.createDataFrame([(f"f{i:03d}", f"s{i % 3}", f"t{i % 2}", random.Random(i % 40).randbytes(2500) + bytes([i])) for i in range(n)], FILES)
    return Store(spark, StoreConfig(root=str(root), container_bytes=1500, **config)), files


def contents(df):
    return {r["file_id"]: bytes(r["content"]) for r in df.collect()}


def named(store):
    """Paths of the files that hold containers."""
    return {f for p in store.tables()[1]["containers"] for f in store.spark.read.parquet(p).inputFiles()}


def test_a_range_read_decodes_wanted_chunks_only(spark, tmp_path):
    store, files = filled(spark, tmp_path / "s")
    store.ingest(files, chunking.regression(files, TEST))
    asked = spark.createDataFrame([("f007", 100, 700)], "file_id string, `from` long, size long")
    got = store.read_range(asked)
    plan = got._jdf.queryExecution().optimizedPlan().toString()
    decoding = plan[plan.index("MapInArrow") :]
    assert "Join" in decoding  # the join with wanted chunks lies below the decoder
    assert "container_id IN" in decoding or "container_id#" in decoding and " IN (" in decoding or "= " in decoding
    assert contents(got) == {"f007": contents(files)["f007"][100:800]}
    assert len(got.inputFiles()) < len(named(store)) + 10


def test_compaction_and_repair_leave_other_containers_alone(spark, tmp_path):
    store, files = filled(spark, tmp_path / "s", min_live_ratio=1.0)
    store.ingest(files, chunking.regression(files, TEST))
    want = contents(files)
    before = named(store)
    store.write_range(spark.createDataFrame([("f059", 0, bytes(1200), 1), ("f059", 1100, bytes(1401), 2), ("f019", 0, bytes(2501), 3)], "file_id string, off long, bytes binary, write_seq long"))
    want["f059"], want["f019"] = bytes(2501), bytes(2501)
    dead = store.orphans()
    touched = {r[0] // BIN for r in dead.select("container_id").distinct().collect()}
    assert touched and {r["container_id"] // BIN for r in store.table("containers").select("container_id").distinct().collect()} - touched
    gone = {tuple(r) for r in dead.select("container_id", "voffset").collect()}
    store.compact()
    after = named(store)
    assert before & after and {int(p.rpartition("/bin=")[2].split("/")[0]) for p in before - after} == touched
    assert not gone & {tuple(r) for r in store.table("containers").select("container_id", "voffset").collect()}
    assert contents(store.materialize()) == want and store.scrub().count() == 0
    version = store.tables()[0]
    store.compact()
    assert store.tables()[0] == version  # nothing to do


def test_overlapping_writes_bury_a_chunk_together(spark, tmp_path):
    store, files = filled(spark, tmp_path / "s", n=1)
    store.ingest(files, chunking.regression(files, TEST))
    writes = [("f000", i, b"x" * 60, i) for i in range(0, 2450, 50)]
    store.write_range(spark.createDataFrame(writes, "file_id string, off long, bytes binary, write_seq long"))
    assert [tuple(r) for r in store.covered().collect()] == [("f000", 0, 2460)]
    left = store.table("stubs").filter("off + len > 2460").select("hash").distinct().count()
    assert store.orphans().count() == store.table("containers").count() - left


def test_partitions_of_a_store_are_merged(spark, tmp_path):
    store, files = filled(spark, tmp_path / "s")
    chunks = partitioning.by_column(chunking.regression(files, TEST), "server")
    store.ingest(files, chunks)
    n = chunks.select("partition", "hash").distinct().count()
    whole = chunks.select("hash").distinct().count()
    assert store.table("containers").count() == n > whole
    assert jobs.reconcile_store(store) == n - whole
    assert store.table("containers").count() == whole and store.orphans().count() == 0
    assert contents(store.materialize()) == contents(files) and store.scrub().count() == 0
    assert jobs.reconcile_store(store) == 0
    store.ingest(files, chunking.regression(files, TEST))  # a later batch without partitions
    assert contents(store.materialize()) == contents(files)


def test_a_second_cycle_leaves_what_is_done(spark, tmp_path):
    store, files = filled(spark, tmp_path / "s", n=8)
    files = files.withColumn("modified_at", F.lit("2024-01-01").cast("timestamp")).withColumn("n_bytes", F.octet_length("content").cast("long"))
    now = F.lit("2024-02-01").cast("timestamp")
    done = {r["job"]: r["result"] for r in jobs.run_cycle(store, files, TEST, PolicyConfig(), now).collect()}
    assert set(done) == {"post_process", "reconcile", "orphans", "compact", "scrub"}
    store.write_range(spark.createDataFrame([("f003", 5, b"new", 1)], "file_id string, off long, bytes binary, write_seq long"))
    jobs.post_process(store, files, TEST, PolicyConfig(), now)
    want = contents(files)
    want["f003"] = want["f003"][:5] + b"new" + want["f003"][8:]
    assert contents(store.materialize()) == want
    fresh = files.withColumn("modified_at", F.when(F.col("file_id") == "f004", F.lit("2024-01-09").cast("timestamp")).otherwise(F.col("modified_at")))
    fresh = fresh.withColumn("content", F.when(F.col("file_id") == "f004", F.encode(F.lit("changed " * 200), "UTF-8")).otherwise(F.col("content")))
    jobs.post_process(store, fresh, TEST, PolicyConfig(), now)
    want["f004"] = b"changed " * 200
    assert contents(store.materialize()) == want


def test_references_name_the_chunks_that_the_index_calls_new(spark, sf):
    chunks = materialise(chunking.regression(corpora.doc(spark, sf), TEST), "chunks")
    first = dedup.references(dedup.ordered(chunks)).select("file_id", "seq", "is_new")
    said = index.classified(chunks.withColumn("partition", F.lit("0")), IndexConfig()).select("file_id", "seq", "is_new")
    assert first.exceptAll(said).count() == said.exceptAll(first).count() == 0


def test_a_chunk_in_a_third_of_all_places(spark):
    rows = spark.range(90_000).select(F.format_string("f%06d", F.col("id") % 3000).alias("file_id"), F.floor(F.col("id") / 3000).cast("int").alias("seq"), F.when(F.col("id") % 3 == 0, F.unhex(F.sha2(F.encode(F.lit("hot"), "UTF-8"), 256))).otherwise(F.unhex(F.sha2(F.encode(F.col("id").cast("string"), "UTF-8"), 256))).alias("hash"), F.lit(10).alias("len"))
    refs = dedup.references(dedup.ordered(rows))
    assert refs.filter("is_new").count() == 60_001 and refs.count() == 90_000
    hot = refs.groupBy("hash").agg(F.count("*").alias("n"), F.min("file_id").alias("least"), F.max(F.when(F.col("is_new"), F.col("file_id"))).alias("kept")).filter("n > 1").collect()
    assert [(r["n"], r["least"] == r["kept"]) for r in hot] == [(30_000, True)]


def test_blocks_are_matched_by_number(spark, sf):
    files = corpora.archive(spark, sf)
    cut = blocks.split(files, 5000, TEST.window - 1, TEST.smax)
    got = chunking.blocked(cut, TEST)
    want = chunking.regression(files, TEST)
    names = ["file_id", "seq", "off", "len", "hash", "cut_kind"]
    assert got.select(names).exceptAll(want.select(names)).count() == 0 and got.count() == want.count()


def test_hybrid_partitions_keep_the_limit_and_merge_by_server(spark, sf):
    chunks = materialise(chunking.regression(corpora.doc(spark, sf), TEST), "chunks")
    limit = max(r[0] for r in chunks.groupBy("server").agg(F.count_distinct("hash")).select("count(DISTINCT hash)").collect()) * 6 // 2
    u = materialise(partitioning.hybrid(chunks, PartitionPlan(ram_limit=limit)), "phase-one")
    assert u.groupBy("partition").count().agg(F.max("count")).first()[0] <= limit // 6 * 1.1
    assert {r[0] for r in u.select("state").distinct().collect()} == {partitioning.PERMANENT, partitioning.TEMPORARY}
    log = reconcile.temporary_level(u)
    across = log.filter(F.substring_index("dup_partition", "/", 1) != F.substring_index("keep_partition", "/", 1))
    assert across.count() == 0
    assert reconcile.survivors(u, log).count() == chunks.select("server", "hash").distinct().count()


@pytest.mark.parametrize("kind", sinks.FORMATS)
def test_results_are_exported(spark, tmp_path, kind):
    df = spark.createDataFrame([("a", b"\x01\xff", 3), ("b", None, 4)], "k string, h binary, n long").withColumn("list", F.array(F.lit(1), F.lit(2)))
    sinks.export(df, str(tmp_path / kind), kind, by=("k",), rows_per_file=1)
    back = spark.read.format(kind).option("header", "true").load(str(tmp_path / kind))
    assert back.count() == 2 and {r["k"] for r in back.collect()} == {"a", "b"}
    with pytest.raises(ValueError):
        sinks.export(df, str(tmp_path / "x"), "xml")


def test_whole_files_are_read(spark, tmp_path):
    (tmp_path / "d").mkdir()
    (tmp_path / "d" / "a.bin").write_bytes(b"abc" * 500)
    (tmp_path / "b.bin").write_bytes(b"")
    files = blocks.binary_files(spark, str(tmp_path), "srv", "bin")
    assert [r["n_bytes"] for r in files.collect()] == [1500]  # an empty file has no chunks, and Spark's source leaves it out
    assert chunking.regression(files, TEST).agg(F.sum("len")).first()[0] == 1500


def run_memory(df, name, mode="append"):
    df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return df.sparkSession.table(name)


def test_streams_of_chunks_and_accesses(spark, tmp_path):
    rows = [("2024-01-01 00:00:00", 1, "a"), ("2024-01-01 00:10:00", 1, "b"), ("2024-01-01 00:20:00", 2, "a"), ("2024-01-03 00:00:00", 3, "c")]
    ev = spark.createDataFrame(rows, "ts string, file_no long, h string").select(F.col("ts").cast("timestamp"), "file_no", F.encode("h", "UTF-8").alias("hash"))
    ev.coalesce(1).write.parquet(str(tmp_path / "ev"))
    source = lambda: spark.readStream.schema(ev.schema).parquet(str(tmp_path / "ev"))
    assert sorted(bytes(r["hash"]) for r in run_memory(stream.recent_distinct(source()), "recent").collect()) == [b"a", b"b", b"c"]
    known = ev.filter("file_no = 2").select("hash")
    new = run_memory(stream.arrivals_against(source(), known), "against").collect()
    assert sorted((bytes(r["hash"]), r["is_new"]) for r in new) == [(b"a", False), (b"a", False), (b"b", True), (b"c", True)]
    both = stream.reads_after_writes(source().filter("hash = X'62'"), source().filter("hash = X'61'"))
    got = run_memory(both, "after").collect()
    assert [(r["file_no"], (r["read_at"] - r["written_at"]).seconds) for r in got] == [(1, 600)]


def test_tables_are_discarded_and_released(spark):
    release(spark)
    a, b = materialise(spark.range(3), "a"), materialise(spark.range(4), "b")
    discard(a)
    discard(a)
    discard(spark.range(2))
    assert b.count() == 4 and release(spark) == 1 and release(spark) == 0


def test_a_session_s_shares_sum_to_its_wall_time(spark, sf):
    from chunkspark.plans import registry

    files = materialise(corpora.doc(spark, sf), "files")
    began = time.perf_counter()
    seconds, held = registry.sessions_of(files, TEST, IndexConfig(), 3)
    wall = time.perf_counter() - began
    assert abs(sum(seconds.values()) - held["wall_seconds"]) < 1e-6 and held["wall_seconds"] <= wall
    assert sum(seconds.values()) > 0.6 * wall and all(v >= 0 for v in seconds.values())


def test_a_walk_takes_candidates_in_parts():
    r = random.Random(5)
    for smax, backup in ((512, None), (512, 2), (300, None)):
        p = TEST.but(smax=smax, backup=backup, levels=0 if backup else 4)
        found = sorted({(r.randrange(1, 20000)): r.randrange(2 if backup else 5) for _ in range(900)}.items())
        whole, parts = cutwalk.streaming(20000, found, p), cutwalk.Walk(20000, p)
        out, at = [], 0
        while at < len(found):
            step = r.randrange(1, 40)
            out += parts.feed(found[max(0, at - 1) : at + step])  # the last one again, as neighbouring blocks may repeat it
            at += step
        assert out + parts.finish() == whole
        assert whole == cutwalk.indexed(20000, np.array([c[0] for c in found]), np.array([c[1] for c in found]), p)


def test_blocks_and_ranges_run_over_many_batches(spark, tmp_path):
    """Files and requests that begin in one Arrow batch and end in another."""
    store, files = filled(spark, tmp_path / "s", n=12)
    files = files.unionByName(spark.createDataFrame([("empty", "s0", "t0", b""), ("none", "s0", "t0", None), ("short", "s0", "t0", b"x")], FILES))
    whole = chunking.regression(files, TEST)
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    spark.conf.set(key, "3")
    try:
        cut = chunking.blocked(blocks.split(files, 700, TEST.window - 1, TEST.smax), TEST)
        columns = ["file_id", "server", "file_type", "seq", "off", "len", "hash", "cut_kind", "level"]
        assert sorted(map(repr, cut.select(columns).collect())) == sorted(map(repr, whole.select(columns).collect()))
        store.ingest(files, whole)
        store.write_range(spark.createDataFrame([("f003", 400, b"z" * 900, 1), ("f003", 600, b"y" * 50, 2)], "file_id string, off long, bytes binary, write_seq long"))
        want = {k: v for k, v in ((r["file_id"], bytes(r["content"] or b"")) for r in files.collect()) if v}
        want["f003"] = want["f003"][:400] + b"z" * 200 + b"y" * 50 + b"z" * 650 + want["f003"][1300:]
        assert contents(store.materialize()) == want
    finally:
        spark.conf.set(key, before)
