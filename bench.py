"""Headline timings at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

`value` is the sum over queries, each run once after a warm-up of the session. `report` holds the figures
one core as the reference measured, savings and chunk sizes, and scaling over parallel sessions."""

from __future__ import annotations

import json
import os
import time
from concurrent.futures import ThreadPoolExecutor

from chunkspark.operators import chunking, dedup, index, metrics
from chunkspark.params import PROD, TEST, IndexConfig
from chunkspark.plans import registry
from chunkspark.session import local_session, materialise
from chunkspark.sources import corpora

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
HEADLINE = (
    "whole_file_savings", "fixed_savings", "basic_chunks", "regression_chunks_k4", "two_divisor_chunks", "archive_chunks", "blocked_chunks", "rabin_candidates",
    "unique_chunks", "copy_histogram", "rc_benefit", "chunk_size_histogram", "within_server_savings", "partition_loss", "shared_chunks_between_servers",
    "index_replay_compact", "merge_log_shuffle", "reconciled_unique", "read_range", "gc_orphans", "ingest_rate_daily",
)


def drain(df) -> int:
    """Compute every row and column without bringing rows to the driver."""
    df.write.format("noop").mode("overwrite").save()
    return 0


def timed(f) -> float:
    began = time.perf_counter()
    f()
    return round(time.perf_counter() - began, 4)


def report(spark) -> dict:
    files = materialise(corpora.build(spark, SF, "doc", "page", "chat"), "bench")
    size = files.selectExpr("sum(n_bytes)").first()[0] / 1e6
    out: dict = {"megabytes": round(size, 3), "configs": {}}
    for kind in ("full", "compact"):
        for parts in (1, 3):
            seconds, held = registry.sessions_of(files, TEST, IndexConfig(kind=kind), parts)
            total = sum(seconds.values())
            out["configs"][f"{kind}/{parts}"] = {
                "mb_per_s": round(size / total, 3), "index_bytes": held["index_bytes"], "peak_bytes": held["peak_bytes"],
                "log_read_share": round((held["disk_reads"] or 0) / held["lookups"], 6), "shares": {k: round(v / total, 4) for k, v in seconds.items()},
            }
    fused = timed(lambda: drain(dedup.unique(chunking.regression(files, TEST))))
    out["fused_chunk_hash_dedup_mb_per_s"] = round(size / fused, 3)
    large = corpora.rand(spark, 512, 1 << 20)
    large = materialise(large.select("file_id", "server", "file_type", "content", "n_bytes"), "large")
    for name, p in (("small_chunks", TEST), ("production_chunks", PROD)):
        spent = timed(lambda p=p: drain(dedup.unique(chunking.regression(large, p))))
        out[f"steady_{name}_mb_per_s"] = round(512 * 1.048576 / spent, 3)
    for name, corpus, p in (("documents", "doc", TEST), ("archive", "archive", PROD)):
        f = corpora.BUILDERS[corpus](spark, SF)
        got = {}
        for method, q in (("basic", p.basic), ("regression", p)):
            c = chunking.content_defined(f, q)
            got[method] = {"savings": dedup.savings(c).first()["savings"], "avg": metrics.average_size(c).first()["avg_len"], "forced": metrics.forced_fraction(c).first()["measured"]}
        out[name] = got
    lone = chunking.regression(files, TEST)
    out["sessions"] = {}
    for n in (1, 2, 4):
        with ThreadPoolExecutor(n) as pool:
            spent = timed(lambda n=n, pool=pool: list(pool.map(lambda _: drain(dedup.unique(lone)), range(n))))
        out["sessions"][n] = round(n * size / spent, 3)
    model = index.memory_model(lone.withColumn("partition", lone["file_type"])).collect()
    out["memory"] = {r["config"]: r["index_bytes"] for r in model}
    return out


def main() -> None:
    spark = local_session(CPUS, 2 * int(CPUS) if CPUS.isdigit() else 16, "16g")
    spark.sparkContext.setLogLevel("ERROR")
    drain(registry.QUERIES["regression_chunks_k4"](spark, SF))
    seconds = {name: timed(lambda name=name: drain(registry.QUERIES[name](spark, SF))) for name in HEADLINE}
    more = report(spark)
    print(json.dumps({"metric": "sum of headline queries", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": os.path.basename(SF), "master": spark.sparkContext.master, "shuffle_partitions": spark.conf.get("spark.sql.shuffle.partitions"), "state": "warm", "report": more}))


if __name__ == "__main__":
    main()
