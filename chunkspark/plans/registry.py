"""Registered queries: every method, variant, baseline, measure and workload over the given tables, and SQL that
gives the same rows where SQL can.

Content-defined chunking uses the scaled parameters of BY_BITS on documents, pages and conversations (their
files are a few KB) and production parameters on archives."""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from functools import wraps

from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from chunkspark.operators import chunking, compress, dedup, index, jobs, metrics, partitioning, policy, reconcile
from chunkspark.operators.store import Store
from chunkspark.params import BY_BITS, PROD, TEST, TINY, ChunkParams, CompressConfig, IndexConfig, JobConfig, PartitionPlan, PolicyConfig, ReconcileConfig, StoreConfig
from chunkspark.plans import oracle as o
from chunkspark.plans import sqlapi
from chunkspark.session import materialise, shared_dir
from chunkspark.sources import blocks, corpora
from chunkspark.streaming import jobs as stream

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE: dict[str, str] = {}

K1, K2 = TEST.but(levels=1), TEST.but(levels=2)
MIN_ONLY, MAX_ONLY, FREE = TEST.basic.but(smax=None), TEST.basic.but(smin=0), TEST.basic.but(smin=0, smax=None)
TWO = TEST.but(levels=0, backup=1)
NOW = "2024-01-31 00:00:00"


def query(sql: str | None = None, name: str | None = None):
    """Register a function of (spark, sf_dir), with its SQL."""

    def add(f: Query) -> Query:
        key = name or f.__name__
        QUERIES[key] = f
        if sql is not None:
            ORACLE[key] = sql
        return f

    return add


def _hex(df: DataFrame) -> DataFrame:
    return df.withColumn("hash", F.lower(F.hex("hash")))


def _doc(spark: SparkSession, d: str) -> DataFrame:
    return corpora.doc(spark, d)


def _chunks(spark: SparkSession, d: str, p: ChunkParams = TEST, *names: str) -> DataFrame:
    return chunking.content_defined(corpora.build(spark, d, *(names or ("doc",))), p)


# -- files ---------------------------------------------------------------------------------------------------


def _listing(corpus: str) -> None:
    @query(o.query("SELECT file_id, server, file_type, n AS n_bytes, sha256(b) AS sha256 FROM files", o.files(corpus)), f"files_{corpus}")
    def run(spark: SparkSession, d: str) -> DataFrame:
        return corpora.BUILDERS[corpus](spark, d).select("file_id", "server", "file_type", "n_bytes", F.sha2("content", 256).alias("sha256"))


for _c in ("doc", "page", "chat", "bench", "archive", "rows"):
    _listing(_c)


# -- chunking ------------------------------------------------------------------------------------------------

_COLUMNS = ("file_id", "seq", "off", "len", "hash", "cut_kind")
_LIST = f"SELECT {', '.join(_COLUMNS)} FROM chunks"


def _list(chunks: DataFrame) -> DataFrame:
    return _hex(chunks.select(*_COLUMNS))


def _method(name: str, p: ChunkParams) -> None:
    @query(o.query(_LIST, o.chunks(p, "doc")), name)
    def run(spark: SparkSession, d: str) -> DataFrame:
        return _list(_chunks(spark, d, p))


for _n, _p in {
    "unbounded_chunks": FREE, "basic_chunks": TEST.basic, "regression_chunks_k1": K1, "regression_chunks_k2": K2, "regression_chunks_k4": TEST,
    "two_divisor_chunks": TWO, "min_only_chunks": MIN_ONLY, "max_only_chunks": MAX_ONLY,
}.items():
    _method(_n, _p)


@query(o.query(_LIST, o.files("doc"), o.fixed(256)))
def fixed_chunks(spark: SparkSession, d: str) -> DataFrame:
    return _list(chunking.fixed(_doc(spark, d), 256))


@query(o.query("SELECT file_id, p AS pos, level FROM cands", o.files("doc"), o.candidates(TEST)))
def rabin_candidates(spark: SparkSession, d: str) -> DataFrame:
    return chunking.candidates(_doc(spark, d), TEST)


@query(o.query(_LIST, o.chunks(TEST, "doc")))
def blocked_chunks(spark: SparkSession, d: str) -> DataFrame:
    """Files cut into blocks, chunked in parallel, give the chunks of whole files."""
    cut = blocks.split(_doc(spark, d), 1000, TEST.window - 1, TEST.smax)
    return _list(chunking.blocked(cut, TEST))


@query(o.query(_LIST, o.chunks(PROD, "archive")))
def archive_chunks(spark: SparkSession, d: str) -> DataFrame:
    """Production sizes on large files."""
    return _list(_chunks(spark, d, PROD, "archive"))


@query(
    o.query(
        "SELECT file_id, s AS start, CASE WHEN f IS NOT NULL THEN f WHEN r IS NOT NULL THEN r % 1099511627776 ELSE s + 512 END AS cut, CASE WHEN f IS NOT NULL THEN 'full' WHEN r IS NOT NULL THEN 'relaxed' ELSE 'forced' END AS cut_kind "
        "FROM (SELECT s.file_id, s.s, min(CASE WHEN c.level = 0 THEN c.p END) AS f, max(CASE WHEN c.level > 0 THEN c.p + (5 - c.level)::BIGINT * 1099511627776 END) AS r "
        "FROM (SELECT file_id, p AS s FROM cands UNION ALL SELECT DISTINCT file_id, 0 FROM cands) s LEFT JOIN cands c ON c.file_id = s.file_id AND c.p - s.s BETWEEN 128 AND 512 GROUP BY ALL)",
        o.files("doc"),
        o.candidates(TEST),
    )
)
def next_cuts(spark: SparkSession, d: str) -> DataFrame:
    return chunking.next_cuts(chunking.candidates(_doc(spark, d), TEST), TEST)


@query(o.query(_LIST, o.chunks(TEST.but(window=48), "doc")))
def sql_table_function(spark: SparkSession, d: str) -> DataFrame:
    """Chunking from SQL, by a lateral table function."""
    sqlapi.register(spark)
    view = f"docs_{uuid.uuid4().hex}"
    _doc(spark, d).createOrReplaceTempView(view)
    return _list(spark.sql(f"SELECT f.file_id, c.* FROM {view} f, LATERAL chunk_regression(f.content, 8, 128, 512, 4) c"))


# -- sizes and cuts ------------------------------------------------------------------------------------------

_BOTH = (o.files("doc"), o.candidates(TEST), o.walk(TEST.basic, "b"), o.walk(TEST, "r"), "sides AS (SELECT 'basic' AS method, * FROM b UNION ALL SELECT 'regression', * FROM r)")


def _both(spark: SparkSession, d: str, p: ChunkParams = TEST, *names: str) -> DataFrame:
    tag = lambda q, m: _chunks(spark, d, q, *names).withColumn("method", F.lit(m))
    return tag(p.basic, "basic").unionByName(tag(p, "regression"))


@query(o.query("SELECT method, (len // 16)::BIGINT AS bucket, count(*) AS n, round(count(*) / sum(count(*)) OVER (PARTITION BY method), 6) AS share FROM sides GROUP BY method, len // 16", *_BOTH))
def chunk_size_histogram(spark: SparkSession, d: str) -> DataFrame:
    return metrics.size_histogram(_both(spark, d), TEST.smax // 32, "method")


@query(o.query("SELECT method, count(*) AS n_chunks, round(avg(len), 6) AS avg_len, round(avg(len) FILTER (WHERE cut_kind <> 'eof'), 6) AS avg_len_cut FROM sides GROUP BY method", *_BOTH))
def avg_chunk_size(spark: SparkSession, d: str) -> DataFrame:
    return metrics.average_size(_both(spark, d), "method")


@query(o.query("SELECT method, cut_kind, count(*) AS n FROM sides GROUP BY ALL", *_BOTH))
def cut_kind_counts(spark: SparkSession, d: str) -> DataFrame:
    return metrics.cut_kinds(_both(spark, d), "method")


_LEVELS = (o.files("doc"), o.candidates(TEST), *(o.walk(TEST.but(levels=k), f"k{k}") for k in range(5)))


@query(
    o.query(
        "SELECT k, sum((cut_kind <> 'eof')::INT)::BIGINT AS windows, sum((cut_kind = 'forced')::INT)::BIGINT AS forced, round(sum((cut_kind = 'forced')::INT) / sum((cut_kind <> 'eof')::INT), 6) AS measured FROM ("
        + " UNION ALL ".join(f"SELECT {k} AS k, * FROM k{k}" for k in range(5))
        + ") GROUP BY k",
        *_LEVELS,
    )
)
def forced_fraction(spark: SparkSession, d: str) -> DataFrame:
    """Forced cuts on documents by relaxation levels 0 to 4."""
    out = None
    for k in range(5):
        one = _chunks(spark, d, TEST.but(levels=k)).withColumn("k", F.lit(k))
        out = one if out is None else out.unionByName(one)
    return metrics.forced_fraction(out, "k")


@query()
def forced_fraction_random(spark: SparkSession, d: str) -> DataFrame:
    """Forced cuts on random bytes by level, chained and on fresh windows, beside the closed form."""
    p = ChunkParams(bits=10, smin=16, smax=2048, window=16)
    files = corpora.rand(spark, 16, 1 << 20)
    fresh = blocks.split(files, p.smax + 1, 0, 0).select(F.concat("file_id", F.lit("/"), F.col("block_no").cast("string")).alias("file_id"), "server", "file_type", F.col("bytes").alias("content")).filter(F.octet_length("content") == p.smax + 1)
    out = None
    for k in range(5):
        q = p.but(levels=k)
        chained = metrics.forced_fraction(chunking.content_defined(files, q)).withColumn("windows_kind", F.lit("chained"))
        single = metrics.forced_fraction(chunking.content_defined(fresh, q).filter("seq = 0")).withColumn("windows_kind", F.lit("fresh"))
        both = chained.unionByName(single).withColumn("k", F.lit(k)).withColumn("closed_form", F.lit(metrics.forced_probability(p.bits, k, p.smax, p.smin)))
        out = both if out is None else out.unionByName(both)
    return out


@query(
    "SELECT bits, k, smin, smax, round(exp(-(smax - smin) / pow(2.0, bits - k)), 15) AS probability FROM (SELECT unnest([8, 10, 12, 16]) AS bits), (SELECT unnest([0, 1, 2, 3, 4]) AS k), (SELECT unnest([0, 1]) AS m), "
    "LATERAL (SELECT 2 * pow(2, bits)::BIGINT AS smax, m * pow(2, bits - 1)::BIGINT AS smin)"
)
def forced_probability_model(spark: SparkSession, d: str) -> DataFrame:
    grid = spark.range(40).select((F.element_at(F.array(*map(F.lit, (8, 10, 12, 16))), (F.col("id") % 4 + 1).cast("int"))).alias("bits"), (F.floor(F.col("id") / 4) % 5).cast("int").alias("k"), F.floor(F.col("id") / 20).alias("m"))
    power = F.pow(F.lit(2.0), F.col("bits"))
    grid = grid.select("bits", "k", (F.col("m") * power / 2).cast("long").alias("smin"), (power * 2).cast("long").alias("smax"))
    return grid.withColumn("probability", F.round(metrics.forced_probability(F.col("bits"), F.col("k"), F.col("smax"), F.col("smin")), 15))


@query()
def random_sizes(spark: SparkSession, d: str) -> DataFrame:
    """Mean chunk size on random bytes beside its closed form, basic and regression."""
    p = BY_BITS[10]
    files = corpora.rand(spark, 16, 1 << 20)
    both = chunking.basic(files, p).withColumn("method", F.lit("basic")).unionByName(chunking.regression(files, p).withColumn("method", F.lit("regression")))
    return metrics.average_size(both, "method").withColumn("closed_form", F.when(F.col("method") == "basic", F.lit(metrics.expected_size(p))))


# -- savings -------------------------------------------------------------------------------------------------


@query(o.query(o.savings("chunks", "file_type"), o.files("doc", "page", "chat"), o.whole()))
def whole_file_savings(spark: SparkSession, d: str) -> DataFrame:
    return dedup.savings(chunking.whole_file(corpora.build(spark, d, "doc", "page", "chat")), "file_type")


@query(o.query(o.savings("chunks", "file_type"), o.files("doc", "page", "chat"), o.fixed(256)))
def fixed_savings(spark: SparkSession, d: str) -> DataFrame:
    return dedup.savings(chunking.fixed(corpora.build(spark, d, "doc", "page", "chat"), 256), "file_type")


_BITS = (6, 8, 10)


def _all_methods(files: DataFrame) -> DataFrame:
    out = chunking.whole_file(files).withColumn("method", F.lit("whole")).withColumn("bits", F.lit(0))
    for bits in _BITS:
        p = BY_BITS[bits]
        for name, one in (("fixed", chunking.fixed(files, 1 << bits)), ("basic", chunking.basic(files, p)), ("regression", chunking.regression(files, p))):
            out = out.unionByName(one.withColumn("method", F.lit(name)).withColumn("bits", F.lit(bits)))
    return out


_METHODS = [o.files("doc"), o.whole("c_whole")]
_TAGGED = ["SELECT 'whole' AS method, 0 AS bits, * FROM c_whole"]
for _b in _BITS:
    _METHODS += [o.fixed(1 << _b, f"c_f{_b}"), o.candidates(BY_BITS[_b], f"cands{_b}"), o.walk(BY_BITS[_b].basic, f"c_b{_b}", f"cands{_b}"), o.walk(BY_BITS[_b], f"c_r{_b}", f"cands{_b}")]
    _TAGGED += [f"SELECT 'fixed', {_b}, * FROM c_f{_b}", f"SELECT 'basic', {_b}, * FROM c_b{_b}", f"SELECT 'regression', {_b}, * FROM c_r{_b}"]
_METHODS.append(f"every AS ({' UNION ALL '.join(_TAGGED)})")


@query(o.query(o.savings("every", "method", "bits", "file_type"), *_METHODS))
def savings_by_method_and_type(spark: SparkSession, d: str) -> DataFrame:
    return dedup.savings(_all_methods(_doc(spark, d)), "method", "bits", "file_type")


_BENEFIT = "SELECT b.file_type, b.savings AS basic, r.savings AS regression, round(r.savings / nullif(b.savings, 0) - 1, 6) AS benefit FROM ({}) b FULL JOIN ({}) r ON b.file_type = r.file_type"
_RC = (o.files("doc", "page", "chat"), o.candidates(TEST), o.walk(TEST.basic, "b"), o.walk(TEST, "r"))
_TOTAL = "SELECT 'total' AS file_type, savings FROM ({})"


@query(o.query(_BENEFIT.format(*(f"SELECT file_type, savings FROM ({o.savings(t, 'file_type')}) UNION ALL {_TOTAL.format(o.savings(t))}" for t in "br")), *_RC))
def rc_benefit(spark: SparkSession, d: str) -> DataFrame:
    """Relative gain of relaxing by type and in all."""
    files = ("doc", "page", "chat")
    sides = []
    for p in (TEST.basic, TEST):
        c = _chunks(spark, d, p, *files)
        sides.append(dedup.savings(c, "file_type").unionByName(dedup.savings(c).withColumn("file_type", F.lit("total"))))
    return metrics.benefit(*sides, "file_type")


_ONCE = "(SELECT file_type, server, hash, min(len) AS len, count(*) AS copies FROM chunks GROUP BY ALL)"
_SUMS = "sum(len * copies)::BIGINT AS total_bytes, sum(len)::BIGINT AS kept_bytes, count(*) AS n_kept"


def _once(spark: SparkSession, d: str) -> DataFrame:
    return _chunks(spark, d).groupBy("file_type", "server", "hash").agg(F.first("len").cast("long").alias("len"), F.count("*").alias("copies"))


def _sums(df) -> DataFrame:
    return df.agg(F.sum(F.col("len") * F.col("copies")).alias("total_bytes"), F.sum("len").alias("kept_bytes"), F.count("*").alias("n_kept"))


@query(o.query(f"SELECT file_type, server, {_SUMS} FROM {_ONCE} GROUP BY CUBE (file_type, server)", o.chunks(TEST, "doc")))
def savings_cube(spark: SparkSession, d: str) -> DataFrame:
    """Bytes kept by deduplication inside (type, server), in all combinations."""
    return _sums(_once(spark, d).cube("file_type", "server"))


@query(o.query(f"SELECT file_type, server, {_SUMS} FROM {_ONCE} GROUP BY ROLLUP (file_type, server)", o.chunks(TEST, "doc")))
def savings_rollup(spark: SparkSession, d: str) -> DataFrame:
    return _sums(_once(spark, d).rollup("file_type", "server"))


@query(o.query(f"SELECT file_type, server, {_SUMS} FROM {_ONCE} GROUP BY GROUPING SETS ((file_type), (server))", o.chunks(TEST, "doc")))
def savings_grouping_sets(spark: SparkSession, d: str) -> DataFrame:
    view = f"once_{uuid.uuid4().hex}"
    _once(spark, d).createOrReplaceTempView(view)
    return spark.sql(f"SELECT file_type, server, sum(len * copies) AS total_bytes, sum(len) AS kept_bytes, count(*) AS n_kept FROM {view} GROUP BY GROUPING SETS ((file_type), (server))")


@query(
    o.query(
        "SELECT method, bits, " + ", ".join(f"max(CASE WHEN file_type = '{t}' THEN savings END) AS {t}" for t in ("de", "en", "es", "fr")) + f" FROM ({o.savings('every', 'method', 'bits', 'file_type')}) GROUP BY method, bits",
        *_METHODS,
    )
)
def savings_pivot(spark: SparkSession, d: str) -> DataFrame:
    """Methods down, types across."""
    return savings_by_method_and_type(spark, d).groupBy("method", "bits").pivot("file_type", ["de", "en", "es", "fr"]).agg(F.first("savings"))


@query(o.query("SELECT method, bits, count(*) AS n_chunks, count(*) * 48 AS metadata_bytes, round(count(*) * 48 / sum(len), 6) AS ratio FROM every GROUP BY method, bits", *_METHODS))
def metadata_volume(spark: SparkSession, d: str) -> DataFrame:
    return metrics.metadata(_all_methods(_doc(spark, d)), 48, "method", "bits")


@query(
    o.query(
        "SELECT e.savings, e.n_unique, s.savings AS sampled FROM (" + o.savings("chunks") + ") e, (" + o.savings("part_of") + ") s",
        o.chunks(TEST, "doc"),
        "part_of AS (SELECT * FROM chunks WHERE ('0x' || substr(hash, 1, 8))::BIGINT % 8 = 0)",
    )
)
def savings_sampled(spark: SparkSession, d: str) -> DataFrame:
    """Savings from a sample by hash beside the exact figure."""
    c = materialise(_chunks(spark, d).select("file_id", "seq", "hash", "len"), "chunks")
    return dedup.savings(c).select("savings", "n_unique").crossJoin(dedup.savings_sampled(c, 8).select(F.col("savings").alias("sampled")))


@query()
def unique_estimated(spark: SparkSession, d: str) -> DataFrame:
    """Distinct chunks by sketch beside the exact number."""
    c = materialise(_chunks(spark, d).select("file_id", "seq", "hash", "len"), "chunks")
    return dedup.savings(c).select("n_unique").crossJoin(dedup.unique_estimate(c).select("n_unique_estimate"))


# -- duplicates ----------------------------------------------------------------------------------------------

_UNIQUE = "SELECT hash, min(len) AS len, count(*) AS copies FROM chunks GROUP BY hash"


@query(o.query(_UNIQUE, o.chunks(TEST, "doc")))
def unique_chunks(spark: SparkSession, d: str) -> DataFrame:
    return _hex(dedup.unique(_chunks(spark, d)).select("hash", "len", "copies"))


@query(o.query("SELECT file_id, seq, hash, copies FROM (SELECT *, count(*) OVER (PARTITION BY hash) AS copies FROM chunks) WHERE copies > 1", o.chunks(TEST, "doc")))
def duplicate_refs(spark: SparkSession, d: str) -> DataFrame:
    refs = dedup.references(_chunks(spark, d))
    copies = refs.groupBy("hash").agg(F.count("*").alias("copies"), F.sum(F.col("is_new").cast("int")).alias("kept")).filter("copies > 1 and kept = 1")
    return _hex(refs.join(copies, "hash").select("file_id", "seq", "hash", "copies"))


@query(o.query("SELECT file_id, seq, row_number() OVER (PARTITION BY hash ORDER BY file_id, seq) = 1 AS is_new, first_value(file_id) OVER (PARTITION BY hash ORDER BY file_id, seq) AS keep_file FROM chunks", o.chunks(TEST, "doc")))
def first_occurrences(spark: SparkSession, d: str) -> DataFrame:
    """Each chunk, whether it is the first of its hash by file and offset, and the file that holds that one."""
    refs = materialise(dedup.references(dedup.ordered(_chunks(spark, d))), "references")
    first = refs.filter("is_new").select("hash", F.col("file_id").alias("keep_file"))
    return refs.join(first, "hash").select("file_id", "seq", "is_new", "keep_file")


@query(
    o.query(
        f"SELECT copies, count(*) AS n_hashes, sum(len * copies)::BIGINT AS bytes, round(copies * count(*) / sum(copies * count(*)) OVER (), 6) AS share FROM ({_UNIQUE}) GROUP BY copies",
        o.chunks(TEST, "doc"),
    )
)
def copy_histogram(spark: SparkSession, d: str) -> DataFrame:
    return dedup.copy_histogram(_chunks(spark, d))


@query(o.query(f"SELECT hash, copies, len FROM ({_UNIQUE}) ORDER BY copies DESC, hash LIMIT 20", o.chunks(TEST, "doc")))
def top_duplicated_chunks(spark: SparkSession, d: str) -> DataFrame:
    return dedup.top_copied(_chunks(spark, d), 20)


@query(
    o.query(
        "SELECT round(count(*) / sum(copies), 6) AS distinct_share, round(sum((copies = 1)::INT) / sum(copies), 6) AS single_share, round(sum((copies = 1)::INT) / count(*), 6) AS single_of_distinct FROM (" + _UNIQUE + ")",
        o.chunks(TEST, "doc", "page", "chat"),
    )
)
def unique_share(spark: SparkSession, d: str) -> DataFrame:
    u = dedup.unique(_chunks(spark, d, TEST, "doc", "page", "chat"))
    single = F.sum((F.col("copies") == 1).cast("int"))
    return u.agg(F.round(F.count("*") / F.sum("copies"), 6).alias("distinct_share"), F.round(single / F.sum("copies"), 6).alias("single_share"), F.round(single / F.count("*"), 6).alias("single_of_distinct"))


_TINY2 = (o.files("doc", name="df"), o.candidates(TINY, "dc", "df"), o.walk(TINY, "dk", "dc", "df"), o.files("bench", name="bf"), o.candidates(TINY, "bc", "bf"), o.walk(TINY, "bk", "bc", "bf"))


@query(o.query("SELECT file_id, count(*) AS n_chunks, sum((hash IN (SELECT hash FROM dk))::INT)::BIGINT AS n_shared FROM bk GROUP BY file_id", *_TINY2))
def bench_passage_hits(spark: SparkSession, d: str) -> DataFrame:
    """Chunks of benchmark passages that occur inside documents: duplication below the file."""
    b, c = _chunks(spark, d, TINY, "bench"), _chunks(spark, d, TINY).select("hash").distinct().withColumn("found", F.lit(1))
    return b.join(c, "hash", "left").groupBy("file_id").agg(F.count("*").alias("n_chunks"), F.count("found").alias("n_shared"))


# -- compression ---------------------------------------------------------------------------------------------


def _compressed(spark: SparkSession, files: DataFrame, chunks: DataFrame, config: CompressConfig) -> DataFrame:
    new = dedup.references(chunks).filter("is_new").select("file_id", "off", "len", "hash")
    return compress.encode(compress.payloads(new, files), config, keep=False)


@query()
def compressed_savings(spark: SparkSession, d: str) -> DataFrame:
    """Savings with and without compression by method and chunk size."""
    files = materialise(_doc(spark, d), "files")
    out = None
    for bits in _BITS:
        p = BY_BITS[bits]
        for name, c in (("basic", chunking.basic(files, p)), ("regression", chunking.regression(files, p)), ("fixed", chunking.fixed(files, 1 << bits))):
            c = materialise(c, "chunks")
            total = c.agg(F.sum("len").cast("long").alias("total_bytes"))
            kept = _compressed(spark, files, c, CompressConfig()).agg(F.sum("len").alias("unique_bytes"), F.sum("stored_len").alias("stored_bytes"))
            one = total.crossJoin(kept).select(
                F.lit(name).alias("method"), F.lit(bits).alias("bits"), "total_bytes", "unique_bytes", "stored_bytes",
                F.round(1 - F.col("unique_bytes") / F.col("total_bytes"), 6).alias("savings"), F.round(1 - F.col("stored_bytes") / F.col("total_bytes"), 6).alias("savings_compressed"),
            )
            out = one if out is None else out.unionByName(one)
    return out


@query()
def compress_skew(spark: SparkSession, d: str) -> DataFrame:
    """How much of the gain of compression the most compressible chunks bring."""
    files = materialise(corpora.build(spark, d, "doc", "page", "chat", "vec"), "files")
    return compress.skew(materialise(_compressed(spark, files, chunking.regression(files, TEST), CompressConfig()).select("len", "stored_len"), "stored"))


@query()
def selective_compression(spark: SparkSession, d: str) -> DataFrame:
    """Chunks that stay raw, by the least gain asked for."""
    files = materialise(_doc(spark, d), "files")
    out = None
    for gain in (0.0, 0.1, 0.3, 0.5):
        stored = _compressed(spark, files, chunking.regression(files, TEST), CompressConfig(min_gain=gain))
        one = stored.groupBy("codec").agg(F.count("*").alias("chunks"), F.sum("stored_len").alias("stored_bytes")).withColumn("min_gain", F.lit(gain))
        out = one if out is None else out.unionByName(one)
    return out


# -- partitions ----------------------------------------------------------------------------------------------


def _within(part: DataFrame) -> DataFrame:
    return dedup.savings(part, "partition")


_PARTED = "parted AS (SELECT *, {} AS partition FROM chunks)"


@query(o.query(o.savings("parted", "partition"), o.chunks(TEST, "doc"), _PARTED.format("server")))
def within_server_savings(spark: SparkSession, d: str) -> DataFrame:
    return _within(partitioning.by_column(_chunks(spark, d), "server"))


@query(o.query(o.savings("parted", "partition"), o.chunks(TEST, "doc"), _PARTED.format("file_type")))
def within_type_savings(spark: SparkSession, d: str) -> DataFrame:
    return _within(partitioning.by_column(_chunks(spark, d), "file_type"))


def _timed(spark: SparkSession, d: str) -> DataFrame:
    files = _doc(spark, d)
    n = corpora.table(spark, d, "documents").count()
    return corpora.timed(files, corpora.trace(spark, d, n))


_TRACE = "trace AS (SELECT event_id, ts, event_id % (SELECT count(*) FROM documents) AS file_no, CASE WHEN event_type = 'purchase' THEN 'write' ELSE 'read' END AS op FROM events WHERE event_type <> 'error')"
_TIMED = f"{_TRACE}, timed AS (SELECT f.file_id, f.file_type, f.n, coalesce(w.ts, TIMESTAMP '{corpora.EPOCH}') AS modified_at FROM files f LEFT JOIN (SELECT file_no, max(ts) AS ts FROM trace WHERE op = 'write' GROUP BY file_no) w ON f.file_id = 'doc:' || w.file_no)"


@query(o.query(o.savings("parted", "partition"), o.chunks(TEST, "doc"), _TIMED, "parted AS (SELECT c.*, floor(floor(epoch(modified_at)) / 604800)::BIGINT::VARCHAR AS partition FROM chunks c JOIN timed t ON t.file_id = c.file_id)"))
def within_time_savings(spark: SparkSession, d: str) -> DataFrame:
    return _within(partitioning.by_time(_chunks(spark, d), _timed(spark, d)))


@query(o.query(o.savings("parted", "partition"), o.chunks(TEST, "doc"), "parted AS (SELECT c.*, server || '/' || file_type AS partition FROM chunks c)"))
def within_path_savings(spark: SparkSession, d: str) -> DataFrame:
    return _within(partitioning.by_path(_chunks(spark, d), _doc(spark, d), 2))


@query(o.query(o.savings("parted", "partition"), o.chunks(TEST, "doc"), "parted AS (SELECT c.*, (('0x' || substr(m, 1, 8))::BIGINT % 8)::VARCHAR AS partition FROM chunks c JOIN (SELECT file_id, min(hash) AS m FROM chunks GROUP BY file_id) l ON l.file_id = c.file_id)"))
def within_similarity_savings(spark: SparkSession, d: str) -> DataFrame:
    return _within(partitioning.by_similarity(_chunks(spark, d), 8))


_LOSS = "SELECT '{0}' AS scheme, count(*) AS partitions, round(1 - max(g) / max(t), 6) AS global_savings, round(1 - sum(u) / max(t), 6) AS within_savings, round((sum(u) - max(g)) / max(t), 6) AS loss FROM (SELECT {0} AS k, sum(len) AS u FROM (SELECT DISTINCT {0}, hash, len FROM chunks) GROUP BY k), (SELECT sum(len) AS t FROM chunks), (SELECT sum(len) AS g FROM (SELECT DISTINCT hash, len FROM chunks))"


@query(o.query(" UNION ALL ".join(_LOSS.format(c) for c in ("server", "file_type")), o.chunks(TEST, "doc")))
def partition_loss(spark: SparkSession, d: str) -> DataFrame:
    c = materialise(_chunks(spark, d), "chunks")
    loss = lambda k: partitioning.loss(partitioning.by_column(c, k)).withColumn("scheme", F.lit(k))
    return loss("server").unionByName(loss("file_type"))


_SRV = "held AS (SELECT hash, min(len) AS len, list_sort(list(DISTINCT server)) AS s FROM chunks GROUP BY hash), one AS (SELECT hash, len, unnest(s) AS server, len(s) AS k FROM held)"


@query(o.query("SELECT server, sum(len)::BIGINT AS unique_bytes, sum(CASE WHEN k > 1 THEN len ELSE 0 END)::BIGINT AS elsewhere_bytes, round(sum(CASE WHEN k > 1 THEN len ELSE 0 END) / sum(len), 6) AS gain FROM one GROUP BY server", o.chunks(TEST, "doc"), _SRV))
def cross_server_gain(spark: SparkSession, d: str) -> DataFrame:
    return partitioning.cross_gain(_chunks(spark, d))


@query(o.query("SELECT a.server AS s1, b.server AS s2, count(*) AS shared_hashes, sum(a.len)::BIGINT AS shared_bytes FROM one a JOIN one b ON a.hash = b.hash AND a.server < b.server GROUP BY ALL", o.chunks(TEST, "doc"), _SRV))
def shared_chunks_between_servers(spark: SparkSession, d: str) -> DataFrame:
    return partitioning.shared_between(_chunks(spark, d))


@query(o.query("SELECT hash FROM chunks WHERE server = 'src0' INTERSECT SELECT hash FROM chunks WHERE server <> 'src0'", o.chunks(TEST, "doc")))
def chunks_shared_with_one_server(spark: SparkSession, d: str) -> DataFrame:
    c = _chunks(spark, d)
    return _hex(c.filter("server = 'src0'").select("hash").intersect(c.filter("server <> 'src0'").select("hash")))


@query(o.query("SELECT hash FROM chunks WHERE server = 'src0' EXCEPT SELECT hash FROM chunks WHERE server <> 'src0'", o.chunks(TEST, "doc")))
def chunks_only_on_one_server(spark: SparkSession, d: str) -> DataFrame:
    c = _chunks(spark, d)
    return _hex(c.filter("server = 'src0'").select("hash").subtract(c.filter("server <> 'src0'").select("hash")))


@query(o.query("SELECT server AS perm, file_type AS temp, count(DISTINCT hash) AS n_chunks FROM chunks GROUP BY ALL", o.chunks(TEST, "doc")))
def partition_stats(spark: SparkSession, d: str) -> DataFrame:
    return partitioning.stats(_chunks(spark, d), PartitionPlan(count=3))


def _plan_query(name: str, plan: Callable[[DataFrame], PartitionPlan], sql: str | None = None) -> None:
    @query(sql, name)
    def run(spark: SparkSession, d: str) -> DataFrame:
        c = materialise(_chunks(spark, d), "chunks")
        return partitioning.planned(c, plan(c))


def _tenth(c: DataFrame) -> int:
    """A limit that one tenth of the distinct chunks fits in."""
    return max(6, c.select("hash").distinct().count() // 10 * 6)


_SPLIT = (
    "keys AS (SELECT server AS perm, count(DISTINCT hash) AS n FROM chunks GROUP BY server), room AS (SELECT greatest(6, count(DISTINCT hash) // 10 * 6) // 6 AS most FROM chunks), "
    "cut AS (SELECT perm, n, most, CASE WHEN n <= most THEN 1 ELSE (n * 7 + most * 6 - 1) // (most * 6) END AS parts FROM keys, room)"
)
_plan_query(
    "partition_plan_memory_bound", lambda c: PartitionPlan(perm="server", temp=None, ram_limit=_tenth(c)),
    o.query(
        "SELECT perm, '' AS temp, k::INT AS part, parts::INT AS parts, CASE WHEN n <= most THEN perm || '/0' ELSE perm || '//' || k END AS partition, CASE WHEN n <= most THEN n ELSE (n + parts - 1) // parts END AS n_chunks, "
        "CASE WHEN n <= most THEN 'permanent' ELSE 'temporary' END AS state FROM (SELECT *, unnest(range(0, parts)) AS k FROM cut)",
        o.chunks(TEST, "doc"), _SPLIT,
    ),
)
_plan_query("partition_plan_hybrid", lambda c: PartitionPlan(perm="server", temp="file_type", ram_limit=_tenth(c)))
_plan_query("partition_plan_three", lambda c: PartitionPlan(perm="server", temp="file_type", count=3))


@query()
def partition_memory(spark: SparkSession, d: str) -> DataFrame:
    """Index memory of each planned partition; none exceeds the limit."""
    c = materialise(_chunks(spark, d), "chunks")
    limit = _tenth(c)
    part = partitioning.assign(c, PartitionPlan(ram_limit=limit))
    return partitioning.index_memory(partitioning.within(part), 6).withColumn("ram_limit", F.lit(limit))


@query(o.query("SELECT server AS perm, hash, min(len) AS len FROM chunks GROUP BY ALL", o.chunks(TEST, "doc")))
def hybrid_dedup(spark: SparkSession, d: str) -> DataFrame:
    """Two levels end to end: servers stay, types are temporary where a server exceeds the limit; each partition is deduplicated
    by itself, then the temporary ones of a server are merged."""
    c = materialise(_chunks(spark, d), "chunks")
    u = materialise(partitioning.hybrid(c, PartitionPlan(perm="server", temp="file_type", ram_limit=max(6, _tenth(c) // 8))), "phase-one")
    return _hex(reconcile.survivors(u, reconcile.temporary_level(u)).select("perm", "hash", "len"))


@query(
    o.query(
        "SELECT n AS temporary_chunks, m AS permanent_chunks, n - m AS merged FROM (SELECT count(*) AS n FROM (SELECT DISTINCT server, file_type, hash FROM chunks)), (SELECT count(*) AS m FROM (SELECT DISTINCT server, hash FROM chunks))",
        o.chunks(TEST, "doc"),
    )
)
def hybrid_levels(spark: SparkSession, d: str) -> DataFrame:
    """Chunks stored by (server, type), by server once the temporary level is merged, and the entries of that merge log."""
    part = _chunks(spark, d).withColumn("perm", F.col("server")).withColumn("state", F.lit(partitioning.TEMPORARY)).withColumn("partition", F.concat_ws("/", "server", "file_type"))
    u = materialise(dedup.unique(part, "perm", "state", "partition"), "phase-one")
    log = materialise(reconcile.temporary_level(u), "merge-log")
    kept = reconcile.survivors(u, log).agg(F.count("*").alias("permanent_chunks"))
    return u.agg(F.count("*").alias("temporary_chunks")).crossJoin(kept).crossJoin(log.agg(F.count("*").alias("merged")))


# -- index ---------------------------------------------------------------------------------------------------


@query(
    o.query(
        "SELECT kind || '/' || parts AS config, parts AS partitions, entries, entry_bytes, entries * entry_bytes AS index_bytes, peak * entry_bytes AS peak_bytes FROM ("
        "SELECT 1::BIGINT AS parts, count(DISTINCT hash) AS entries, count(DISTINCT hash) AS peak FROM chunks UNION ALL SELECT count(*), sum(u)::BIGINT, max(u) FROM (SELECT file_type, count(DISTINCT hash) AS u FROM chunks GROUP BY file_type)), "
        "(SELECT 'full' AS kind, 48::BIGINT AS entry_bytes UNION ALL SELECT 'compact', 6)",
        o.chunks(TEST, "doc"),
    )
)
def index_memory_model(spark: SparkSession, d: str) -> DataFrame:
    return index.memory_model(partitioning.by_column(_chunks(spark, d), "file_type"))


_REPLAY = "SELECT file_type AS partition, count(*) AS lookups, (count(*) - count(DISTINCT hash)) AS duplicates, count(DISTINCT hash) AS entries FROM chunks GROUP BY file_type"
_CONFIGS = {"full": IndexConfig(kind="full"), "compact": IndexConfig(), "no_prefetch": IndexConfig(prefetch=1, cache_entries=1)}


def _replay(name: str, config: IndexConfig) -> None:
    @query(o.query(_REPLAY, o.chunks(TEST, "doc")), f"index_replay_{name}")
    def run(spark: SparkSession, d: str) -> DataFrame:
        part = partitioning.by_column(_chunks(spark, d), "file_type")
        return index.replay(part, config).select("partition", "lookups", "duplicates", "entries")


for _n, _cfg in _CONFIGS.items():
    _replay(_n, _cfg)


@query(o.query("SELECT file_type AS partition, file_id, seq, row_number() OVER (PARTITION BY file_type, hash ORDER BY file_id, off) = 1 AS is_new FROM chunks", o.chunks(TEST, "doc")))
def index_classification(spark: SparkSession, d: str) -> DataFrame:
    return index.classified(partitioning.by_column(_chunks(spark, d), "file_type"), IndexConfig())


@query()
def index_replay_costs(spark: SparkSession, d: str) -> DataFrame:
    """Memory and log reads of each kind of index; every corpus arrives twice, as a backup would."""
    c = materialise(_chunks(spark, d), "chunks")
    twice = c.unionByName(c.withColumn("file_id", F.concat(F.lit("~"), "file_id")))
    part = materialise(partitioning.by_column(twice, "file_type"), "parts")
    out = None
    for name, config in _CONFIGS.items():
        one = metrics.disk_share(index.replay(part, config)).withColumn("config", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out


@query(
    o.query(
        "SELECT config, file_type AS partition, 2 * count(*) AS lookups, 2 * count(*) - count(DISTINCT hash) AS duplicates, count(DISTINCT hash) AS entries FROM chunks, (SELECT unnest(['full', 'compact', 'no_prefetch']) AS config) GROUP BY ALL",
        o.chunks(TEST, "doc"),
    )
)
def index_replay_twice(spark: SparkSession, d: str) -> DataFrame:
    """What each kind of index says of a corpus that arrives twice."""
    return index_replay_costs(spark, d).select("config", "partition", "lookups", "duplicates", "entries")


_MODEL = ORACLE["index_memory_model"]


@query(f"SELECT config, peak_bytes, round(max(peak_bytes) OVER () / peak_bytes, 6) AS reduction FROM ({_MODEL})")
def ram_reduction(spark: SparkSession, d: str) -> DataFrame:
    return metrics.reduction(index_memory_model(spark, d))


@query()
def index_reads_per_thousand(spark: SparkSession, d: str) -> DataFrame:
    """Median and upper quartile of log reads per thousand lookups when everything arrives twice."""
    c = materialise(_chunks(spark, d), "chunks")
    twice = c.unionByName(c.withColumn("file_id", F.concat(F.lit("~"), "file_id")))
    return metrics.reads_per_thousand(index.read_series(partitioning.by_column(twice, "file_type"), IndexConfig(), 500))


# -- reconciliation ------------------------------------------------------------------------------------------

_LOG = (
    "dist AS (SELECT DISTINCT {0} AS partition, hash FROM chunks), keep AS (SELECT hash, min(partition) AS keep_partition FROM dist GROUP BY hash)",
    "SELECT d.partition AS dup_partition, k.keep_partition, d.hash FROM dist d JOIN keep k ON k.hash = d.hash WHERE d.partition <> k.keep_partition",
)


def _distinct(spark: SparkSession, d: str, by: str = "server") -> DataFrame:
    return materialise(partitioning.within(partitioning.by_column(_chunks(spark, d), by)).drop("copies"), "phase-one")


def _log(df: DataFrame) -> DataFrame:
    return _hex(df.select("dup_partition", "keep_partition", "hash"))


_PAIR = "SELECT 'src1' AS dup_partition, 'src0' AS keep_partition, hash FROM (SELECT hash FROM chunks WHERE server = 'src0' INTERSECT SELECT hash FROM chunks WHERE server = 'src1')"


@query(o.query(_PAIR, o.chunks(TEST, "doc")))
def merge_log_pair(spark: SparkSession, d: str) -> DataFrame:
    u = _distinct(spark, d)
    return _log(reconcile.pair(u.filter("partition = 'src0'"), u.filter("partition = 'src1'")))


def _strategy(name: str, config: ReconcileConfig) -> None:
    @query(o.query(_LOG[1], o.chunks(TEST, "doc"), _LOG[0].format("server")), name)
    def run(spark: SparkSession, d: str) -> DataFrame:
        return _log(reconcile.reconcile(_distinct(spark, d), config))


_strategy("merge_log_shuffle", ReconcileConfig())
_strategy("merge_log_full", ReconcileConfig(strategy="iterative_hash", group=7))
_strategy("merge_log_sort_merge", ReconcileConfig(strategy="sort_merge", group=7))


@query(o.query(_LOG[1], o.chunks(TEST, "doc"), "chosen AS (SELECT * FROM chunks WHERE server IN ('src0', 'src1', 'src2', 'src3'))", _LOG[0].format("server").replace("FROM chunks", "FROM chosen")))
def merge_log_selective(spark: SparkSession, d: str) -> DataFrame:
    return _log(reconcile.selective(_distinct(spark, d), ["src0", "src1", "src2", "src3"]))


@query(o.query("SELECT min(server) AS partition, hash FROM chunks GROUP BY hash", o.chunks(TEST, "doc")))
def reconciled_unique(spark: SparkSession, d: str) -> DataFrame:
    u = _distinct(spark, d)
    return _hex(reconcile.survivors(u, reconcile.shuffle_group(u)).select("partition", "hash"))


@query(o.query("SELECT count(DISTINCT hash) AS stored FROM chunks", o.chunks(TEST, "doc")))
def reconciled_later(spark: SparkSession, d: str) -> DataFrame:
    """Selective now and the rest at an idle time stores as little as one full run."""
    u = _distinct(spark, d)
    now, later = reconcile.deferred(u, ["src0", "src1", "src2"])
    left = reconcile.survivors(reconcile.survivors(u, now), later)
    return left.agg(F.count("*").alias("stored"))


_GROUPED = (
    "dist AS (SELECT DISTINCT server, hash FROM chunks), nth AS (SELECT server, row_number() OVER (ORDER BY server) - 1 AS i FROM (SELECT DISTINCT server FROM chunks)), "
    "whole AS (SELECT count(*) AS n, count(DISTINCT hash) AS u FROM dist), servers AS (SELECT count(*) AS k FROM nth), firsts AS (SELECT hash, min(i) AS i FROM dist JOIN nth USING (server) GROUP BY hash), "
    "steps AS (SELECT g, unnest(range(1, (k + g - 1) // g)) AS p FROM servers, (SELECT unnest([5, 10, 20]) AS g)), "
    "costs AS (SELECT g, sum((SELECT count(*) FROM firsts WHERE i < p * g)) AS scanned FROM steps GROUP BY g)"
)


@query(
    o.query(
        "SELECT s AS strategy, g::INT AS \"group\", ((k + g - 1) // g)::INT AS passes, coalesce(scanned, 0)::BIGINT AS scanned, n - u AS log_entries, u AS unique_after FROM (SELECT unnest(['iterative_hash', 'sort_merge']) AS s), (SELECT unnest([5, 10, 20]) AS g) LEFT JOIN costs USING (g), servers, whole "
        "UNION ALL SELECT 'shuffle_group', 20, 1, n, n - u, u FROM whole",
        o.chunks(TEST, "doc"), _GROUPED,
    )
)
def reconcile_cost(spark: SparkSession, d: str) -> DataFrame:
    """Passes, records scanned and log entries by strategy and group size."""
    u = _distinct(spark, d)
    out = []
    for strategy in ("iterative_hash", "sort_merge"):
        for group in (5, 10, 20):
            log, cost = reconcile.iterative(u, ReconcileConfig(strategy=strategy, group=group))
            out.append((strategy, group, cost.passes, cost.scanned, cost.log_entries, reconcile.survivors(u, log).count()))
    log = reconcile.shuffle_group(u)
    out.append(("shuffle_group", 20, 1, u.count(), log.count(), reconcile.survivors(u, log).count()))
    return spark.createDataFrame(out, "strategy string, group int, passes int, scanned long, log_entries long, unique_after long")


_ALIKE = (
    "dist AS (SELECT DISTINCT server AS p, hash FROM chunks), low AS (SELECT * FROM (SELECT p, hash, row_number() OVER (PARTITION BY p ORDER BY hash) AS r FROM dist) WHERE r <= 64), "
    "pairs AS (SELECT DISTINCT a.p AS a, b.p AS b FROM low a JOIN low b ON a.hash = b.hash AND a.p < b.p), "
    "joint AS (SELECT a, b, hash, count(*) AS n FROM pairs JOIN low ON p = a OR p = b GROUP BY ALL), least AS (SELECT *, row_number() OVER (PARTITION BY a, b ORDER BY hash) AS r FROM joint)"
)


@query(o.query("SELECT a, b, likeness FROM (SELECT a, b, round(sum((n = 2)::INT) / count(*), 6) AS likeness FROM least WHERE r <= 64 GROUP BY a, b) WHERE likeness >= 0.01", o.chunks(TEST, "doc"), _ALIKE))
def partitions_alike(spark: SparkSession, d: str) -> DataFrame:
    """Pairs of partitions worth reconciling, by sketch."""
    return reconcile.alike(_distinct(spark, d), 64, 0.01)


@query(
    o.query(
        "SELECT *, CASE WHEN gain_bytes > 0.01 * stored_bytes THEN 'full' ELSE 'deferred' END AS choice FROM (SELECT (8 * sum(len * n))::BIGINT AS stored_bytes, (8 * sum(len * (n - 1)))::BIGINT AS gain_bytes FROM (SELECT hash, min(len) AS len, count(DISTINCT server) AS n FROM chunks WHERE ('0x' || substr(hash, 1, 8))::BIGINT % 8 = 0 GROUP BY hash))",
        o.chunks(TEST, "doc"),
    )
)
def reconcile_gain_estimate(spark: SparkSession, d: str) -> DataFrame:
    u = _distinct(spark, d)
    return reconcile.gain_estimate(u, 8).withColumn("choice", F.lit(reconcile.choose(u, 8)))


# -- store ---------------------------------------------------------------------------------------------------


def _stored(spark: SparkSession, d: str, **config) -> tuple[Store, DataFrame]:
    files = _doc(spark, d)
    store = Store(spark, StoreConfig(root=f"{shared_dir(spark)}/store-{uuid.uuid4().hex}", container_bytes=256 << 10, **config))
    store.ingest(files, chunking.regression(files, TEST))
    return store, files


def _writes(spark: SparkSession, d: str, files: DataFrame) -> DataFrame:
    """Overwritten ranges from the trace: place, length and bytes follow from the event's number."""
    n = corpora.table(spark, d, "documents").count()
    ev = corpora.trace(spark, d, n).filter("op = 'write'").select("event_id", F.concat(F.lit("doc:"), F.col("file_no").cast("string")).alias("file_id"))
    w = ev.join(files.select("file_id", "n_bytes"), "file_id").filter("n_bytes > 0").withColumn("off", F.col("event_id") * 37 % F.col("n_bytes"))
    size = F.least(1 + F.col("event_id") * 29 % 900, F.col("n_bytes") - F.col("off")).cast("int")
    return w.select("file_id", "off", F.substring(F.encode(F.repeat(F.md5(F.col("event_id").cast("string")), F.lit(29)), "UTF-8"), F.lit(1), size).alias("bytes"), F.col("event_id").alias("write_seq"))


_WRITES = f"{_TRACE}, writes AS (SELECT f.file_id, event_id * 37 % n AS off, least(1 + event_id * 29 % 900, n - event_id * 37 % n) AS len, event_id AS seq, repeat(md5(event_id::VARCHAR), 29) AS t FROM trace JOIN files f ON f.file_id = 'doc:' || file_no WHERE op = 'write' AND n > 0)"


@query(o.query("SELECT file_id, seq, off, len, hash FROM chunks", o.chunks(TEST, "doc")))
def stub_refs(spark: SparkSession, d: str) -> DataFrame:
    store, _ = _stored(spark, d)
    return _hex(store.table("stubs").select("file_id", "seq", "off", "len", "hash"))


@query(o.query("SELECT file_id, sha256(b[n // 3 + 1 : n // 3 + 700]) AS sha256 FROM files WHERE n > 0", o.files("doc")))
def read_range(spark: SparkSession, d: str) -> DataFrame:
    """700 bytes of each file from a third of it on."""
    store, files = _stored(spark, d)
    asked = files.filter("n_bytes > 0").select("file_id", F.floor(F.col("n_bytes") / 3).alias("from"), F.lit(700).alias("size"))
    return store.read_range(asked).select("file_id", F.sha2("content", 256).alias("sha256"))


@query(
    o.query(
        "SELECT file_id, sha256(unhex(string_agg(coalesce(o.hx, substr(hex(f.b), 2 * p - 1, 2)), '' ORDER BY p))) AS sha256 FROM (SELECT file_id, b, unnest(range(1, n + 1)) AS p FROM files) f LEFT JOIN over o USING (file_id, p) GROUP BY file_id",
        o.files("doc"), _WRITES,
        "over AS (SELECT file_id, off + i AS p, arg_max(hex(encode(substr(t, i, 1))), seq) AS hx FROM (SELECT *, unnest(range(1, len + 1)) AS i FROM writes) GROUP BY file_id, off + i)",
    ).replace("substr(hex(f.b), 2 * p - 1, 2)", "hex(f.b[p:p])")
)
def materialize_after_writes(spark: SparkSession, d: str) -> DataFrame:
    store, files = _stored(spark, d)
    store.write_range(_writes(spark, d, files))
    return store.materialize().select("file_id", F.sha2("content", 256).alias("sha256"))


@query(o.query("SELECT file_id, count(DISTINCT blk) AS n_dirty FROM (SELECT file_id, unnest(range(off // 256, (off + len - 1) // 256 + 1)) AS blk FROM writes) GROUP BY file_id", o.files("doc"), _WRITES))
def dirty_blocks(spark: SparkSession, d: str) -> DataFrame:
    store, files = _stored(spark, d)
    store.write_range(_writes(spark, d, files))
    return store.dirty_blocks(256).groupBy("file_id").agg(F.sum("n_dirty").alias("n_dirty"))


# A chunk is needed unless every one of its bytes was overwritten, by whichever writes.
_NEEDED = "bytes AS (SELECT DISTINCT file_id, unnest(range(off, off + len)) AS at FROM writes), needed AS (SELECT DISTINCT hash FROM (SELECT c.file_id, c.seq, c.len, c.hash, count(b.at) AS n FROM chunks c LEFT JOIN bytes b ON b.file_id = c.file_id AND b.at >= c.off AND b.at < c.off + c.len GROUP BY ALL) WHERE n < len)"


@query(o.query("SELECT DISTINCT hash FROM chunks WHERE hash NOT IN (SELECT hash FROM needed)", o.chunks(TEST, "doc"), _WRITES, _NEEDED))
def gc_orphans(spark: SparkSession, d: str) -> DataFrame:
    store, files = _stored(spark, d)
    store.write_range(_writes(spark, d, files))
    return _hex(store.orphans().select("hash"))


@query(o.query("SELECT hash FROM needed", o.chunks(TEST, "doc"), _WRITES, _NEEDED))
def compacted_layout(spark: SparkSession, d: str) -> DataFrame:
    """What containers hold after compaction, found through the redirection table."""
    store, files = _stored(spark, d, min_live_ratio=1.0)
    store.write_range(_writes(spark, d, files))
    store.compact()
    held = store.locate(store.table("containers").select("container_id", "voffset", "hash", "stored_len"))
    return _hex(held.filter("poffset <= voffset").select("hash"))


@query("SELECT unnest(['damaged', 'dangling', 'gap']) AS kind, 0::BIGINT AS n")
def scrub_report(spark: SparkSession, d: str) -> DataFrame:
    """A sound store has no corruption; tests plant some."""
    store, _ = _stored(spark, d)
    kinds = spark.createDataFrame([("damaged",), ("dangling",), ("gap",)], "kind string")
    return kinds.join(store.scrub(), "kind", "left").groupBy("kind").agg(F.count("container_id").alias("n"))


@query(
    o.query(
        "SELECT file_id, sha256(unhex(string_agg(coalesce(o.hx, hex(f.b[p:p])), '' ORDER BY p))) AS sha256 FROM (SELECT file_id, b, unnest(range(1, n + 1)) AS p FROM files) f LEFT JOIN over o USING (file_id, p) GROUP BY file_id",
        o.files("doc"), _WRITES,
        "over AS (SELECT file_id, off + i AS p, arg_max(hex(encode(substr(t, i, 1))), seq) AS hx FROM (SELECT *, unnest(range(1, len + 1)) AS i FROM writes) GROUP BY file_id, off + i)",
    )
)
def life_cycle(spark: SparkSession, d: str) -> DataFrame:
    """Ingest, overwrite, deduplicate again, collect and compact: every file still reads back whole."""
    store, files = _stored(spark, d, min_live_ratio=1.0)
    store.write_range(_writes(spark, d, files))
    jobs.rededup(store, TEST, files.select("file_id", "server", "file_type"))
    store.compact()
    return store.materialize().select("file_id", F.sha2("content", 256).alias("sha256"))


@query(o.query("SELECT c.file_id, c.seq, c.hash, m.part FROM chunks c JOIN (SELECT hash, min(server) AS part FROM chunks GROUP BY hash) m ON m.hash = c.hash", o.chunks(TEST, "doc")))
def chunk_merge(spark: SparkSession, d: str) -> DataFrame:
    """A store filled by server and then merged: the partition that holds each reference's chunk."""
    files = _doc(spark, d)
    store = Store(spark, StoreConfig(root=f"{shared_dir(spark)}/store-{uuid.uuid4().hex}", container_bytes=256 << 10))
    store.ingest(files, partitioning.by_column(chunking.regression(files, TEST), "server"))
    jobs.reconcile_store(store)
    held = store.table("containers").select("container_id", "voffset", "part")
    return _hex(store.table("stubs").join(held, ["container_id", "voffset"]).select("file_id", "seq", "hash", "part"))


@query(o.query("SELECT file_id, sha256(b) AS sha256 FROM files WHERE n > 0", o.files("doc")))
def merged_store_reads(spark: SparkSession, d: str) -> DataFrame:
    """Every file of a store that was filled by type and then merged, read back whole."""
    files = _doc(spark, d)
    store = Store(spark, StoreConfig(root=f"{shared_dir(spark)}/store-{uuid.uuid4().hex}", container_bytes=256 << 10))
    store.ingest(files, partitioning.by_column(chunking.regression(files, TEST), "file_type"))
    jobs.reconcile_store(store)
    return store.materialize().select("file_id", F.sha2("content", 256).alias("sha256"))


# -- policy and trace ----------------------------------------------------------------------------------------


def _now() -> Column:
    return F.lit(NOW).cast("timestamp")


def _accesses(spark: SparkSession, d: str) -> DataFrame:
    return corpora.trace(spark, d, corpora.table(spark, d, "documents").count())


@query(o.query(f"SELECT file_id, n AS n_bytes FROM timed WHERE modified_at <= TIMESTAMP '{NOW}' - INTERVAL 24 HOUR AND n >= 64 AND file_type <> 'fr'", o.files("doc"), _TIMED))
def candidates_24h(spark: SparkSession, d: str) -> DataFrame:
    rules = PolicyConfig(min_age="24 hours", exclude_types=("fr",), min_bytes=64)
    return policy.candidates(_timed(spark, d), rules, _now()).select("file_id", "n_bytes")


@query(o.query("SELECT count(*) FILTER (WHERE op = 'read') AS reads, count(*) FILTER (WHERE op = 'write') AS writes, round(count(*) FILTER (WHERE op = 'read') / count(*) FILTER (WHERE op = 'write'), 6) AS reads_per_write FROM trace", _TRACE))
def read_write_ratio(spark: SparkSession, d: str) -> DataFrame:
    return policy.read_write(_accesses(spark, d))


def _ingested(spark: SparkSession, d: str) -> DataFrame:
    files = _doc(spark, d).select(F.substring_index("file_id", ":", -1).cast("long").alias("file_no"), "n_bytes")
    return _accesses(spark, d).filter("op = 'write'").join(files, "file_no")


_RATE = "SELECT {0} AS window_start, sum(n)::BIGINT AS written_bytes, round(sum(n) / 1e6 / 86400, 9) AS mb_per_s FROM trace JOIN files f ON f.file_id = 'doc:' || file_no WHERE op = 'write' GROUP BY 1"


@query(o.query("SELECT strftime(window_start, '%Y-%m-%d %H:%M') AS window_start, written_bytes, mb_per_s FROM (" + _RATE.format("date_trunc('day', ts)") + ")", o.files("doc"), _TRACE))
def ingest_rate_daily(spark: SparkSession, d: str) -> DataFrame:
    return metrics.ingest_rate(_ingested(spark, d), "1 day").withColumn("window_start", F.date_format("window_start", "yyyy-MM-dd HH:mm"))


@query(
    o.query(
        "SELECT strftime(window_start, '%Y-%m-%d %H:%M') AS window_start, written_bytes, mb_per_s FROM (" + _RATE.format("x").replace("FROM trace", "FROM (SELECT *, unnest(list_transform(range(0, 4), lambda i: date_trunc('day', ts) + to_hours(6 * (hour(ts) // 6 - i)))) AS x FROM trace)") + ")",
        o.files("doc"),
        _TRACE,
    )
)
def ingest_rate_sliding(spark: SparkSession, d: str) -> DataFrame:
    return metrics.ingest_rate(_ingested(spark, d), "1 day", "6 hours").withColumn("window_start", F.date_format("window_start", "yyyy-MM-dd HH:mm"))


@query(
    o.query(
        "SELECT age_hours, reads, round(sum(reads) OVER (ORDER BY age_hours) / sum(reads) OVER (), 6) AS cum_share FROM (SELECT (floor((epoch(ts)::BIGINT - epoch(born)::BIGINT) / 86400) * 24)::BIGINT AS age_hours, count(*) AS reads "
        "FROM (SELECT event_id, file_no, op, date_trunc('second', ts) AS ts FROM trace) t JOIN (SELECT file_no, date_trunc('second', min(ts)) AS born FROM trace GROUP BY file_no) USING (file_no) WHERE op = 'read' GROUP BY 1)",
        _TRACE,
    )
)
def access_age_cdf(spark: SparkSession, d: str) -> DataFrame:
    return policy.access_age(_accesses(spark, d))


@query(
    o.query(
        "SELECT file_no, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS session_start, count(*) AS events FROM (SELECT *, sum(fresh) OVER (PARTITION BY file_no ORDER BY ts, event_id) AS s FROM (SELECT *, "
        "CASE WHEN ts - lag(ts) OVER (PARTITION BY file_no ORDER BY ts, event_id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM trace)) GROUP BY file_no, s",
        _TRACE,
    )
)
def access_sessions(spark: SparkSession, d: str) -> DataFrame:
    return policy.sessions(_accesses(spark, d)).withColumn("session_start", F.date_format("session_start", "yyyy-MM-dd HH:mm:ss"))


@query(
    o.query(
        "SELECT event_id, file_no, strftime(w, '%Y-%m-%d %H:%M:%S') AS written_at FROM (SELECT *, last_value(CASE WHEN op = 'write' THEN ts END IGNORE NULLS) OVER (PARTITION BY file_no ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS w FROM trace) WHERE op = 'read'",
        _TRACE,
    )
)
def last_write_before_read(spark: SparkSession, d: str) -> DataFrame:
    return policy.last_write_before(_accesses(spark, d)).select("event_id", "file_no", F.date_format("written_at", "yyyy-MM-dd HH:mm:ss").alias("written_at"))


@query(o.query("SELECT (props->>'k')::BIGINT AS k, count(*) AS n FROM events GROUP BY 1"))
def events_by_key(spark: SparkSession, d: str) -> DataFrame:
    """Events by a field of their JSON properties."""
    k = F.from_json("props", "k long")["k"]
    return corpora.table(spark, d, "events").groupBy(k.alias("k")).agg(F.count("*").alias("n"))


# -- streams -------------------------------------------------------------------------------------------------


def _streamed(spark: SparkSession, d: str, inline: bool) -> DataFrame:
    """All documents through the stream in four arrivals, two files a trigger."""
    base = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    files = _doc(spark, d).select("file_id", "server", "file_type", "content")
    files.repartition(8, "file_id").write.parquet(f"{base}/in")
    each = stream.inline(f"{base}/out", f"{base}/hashes", TEST) if inline else stream.post_processor(f"{base}/hashes", TEST)
    arriving = stream.arrivals(spark, f"{base}/in", "file_id string, server string, file_type string, content binary", JobConfig(max_files_per_trigger=4))
    stream.run_once(arriving, each, f"{base}/checkpoint")
    return _hex(stream.known(spark, f"{base}/hashes").select("hash", "len"))


_SET = "SELECT DISTINCT hash, len FROM chunks"


@query(o.query(_SET, o.chunks(TEST, "doc")))
def stream_post_process(spark: SparkSession, d: str) -> DataFrame:
    return _streamed(spark, d, inline=False)


@query(o.query(_SET, o.chunks(TEST, "doc")))
def stream_inline(spark: SparkSession, d: str) -> DataFrame:
    return _streamed(spark, d, inline=True)


@query(o.query("SELECT file_id, sha256(b) AS sha256 FROM files WHERE n > 0", o.files("doc")))
def stream_inline_store(spark: SparkSession, d: str) -> DataFrame:
    """All documents deduplicated on the write path into a store, read back whole."""
    base = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    files = _doc(spark, d).select("file_id", "server", "file_type", "content")
    files.repartition(4, "file_id").write.parquet(f"{base}/in")
    store = Store(spark, StoreConfig(root=f"{base}/store", container_bytes=256 << 10))
    arriving = stream.arrivals(spark, f"{base}/in", "file_id string, server string, file_type string, content binary", JobConfig(max_files_per_trigger=2))
    stream.run_once(arriving, stream.inline_store(store, TEST), f"{base}/checkpoint")
    return store.materialize().select("file_id", F.sha2("content", 256).alias("sha256"))


# -- throughput ----------------------------------------------------------------------------------------------


def _clock(f: Callable[[], object]) -> float:
    began = time.perf_counter()
    f()
    return time.perf_counter() - began


def sessions_of(files: DataFrame, p: ChunkParams, config: IndexConfig, parts: int) -> tuple[dict[str, float], dict[str, float]]:
    """Seconds by activity, which sum to the wall time of one deduplication session from files to stored chunks, and what it held:
    index bytes, log reads, lookups, and busy_seconds of all cores in chunking, hashing, lookups and compression.

    Files are read, cut and hashed in one pass, and new chunks read, compressed and written in another; a pass's wall time is shared
    out by the seconds that the workers spent, and what is left of it is reading or storing."""
    spark = files.sparkSession
    cores = spark.sparkContext.defaultParallelism
    seconds: dict[str, float] = {}

    def split(wall: float, rest: str, **spent: float) -> None:
        inside = {k: min(v / cores, wall) for k, v in spent.items()}
        scale = min(1.0, 0.98 * wall / max(sum(inside.values()), 1e-9))
        for k, v in inside.items():
            seconds[k.replace("_", " ")] = v * scale
        seconds[rest] = wall - sum(inside.values()) * scale

    began = time.perf_counter()
    chunks = materialise(chunking.content_defined(files, p.but(backup=None), clock=True), "chunks")
    wall = time.perf_counter() - began
    cut, hashed = chunks.agg(F.sum("cut_s"), F.sum("hash_s")).first()
    split(wall, "reading existing data", chunking=cut or 0.0, hashing=hashed or 0.0)
    chunks = chunks.drop("cut_s", "hash_s")
    held: dict[str, float] = {}

    def look() -> DataFrame:
        part = partitioning.assign(chunks, PartitionPlan(count=parts, entry_bytes=config.entry_bytes)) if parts > 1 else chunks.withColumn("partition", F.lit("0"))
        r = index.replay(part, config).agg(F.sum("index_bytes"), F.max("index_bytes"), F.sum("disk_reads"), F.sum("lookups"), F.sum("seconds")).first()
        held.update(index_bytes=r[0], peak_bytes=r[1], disk_reads=r[2], lookups=r[3], look_seconds=r[4])
        return part

    began = time.perf_counter()
    distinct = partitioning.within(look()).drop("copies")
    seconds["index lookup"] = time.perf_counter() - began
    began = time.perf_counter()
    if parts > 1:
        distinct = materialise(distinct, "phase-one")
        distinct = reconcile.survivors(distinct, reconcile.shuffle_group(distinct))
    kept = distinct.select("loc")
    if parts > 1:
        kept = materialise(kept, "kept")
    seconds["reconciliation"] = time.perf_counter() - began if parts > 1 else 0.0
    began = time.perf_counter()
    new = chunks.withColumn("loc", dedup.place(F.col("file_id"), F.col("seq"))).join(kept, "loc", "left_semi").select("file_id", "off", "len", "hash")
    stored = materialise(compress.encode(compress.payloads(new, files), CompressConfig(), clock=True), "containers")
    wall = time.perf_counter() - began
    packed = stored.agg(F.sum("pack_s")).first()[0] or 0.0
    split(wall, "storing unique data", compression=packed)
    held["busy_seconds"] = (cut or 0.0) + (hashed or 0.0) + packed + held["look_seconds"]
    held["wall_seconds"] = sum(seconds.values())
    return seconds, held


def _sessions(spark: SparkSession, d: str) -> list[tuple]:
    files = materialise(corpora.build(spark, d, "doc", "page", "chat").select("file_id", "server", "file_type", "content", "n_bytes"), "files")
    size = files.agg(F.sum("n_bytes")).first()[0] or 0
    out = []
    for kind in ("full", "compact"):
        for parts in (1, 3):
            seconds, held = sessions_of(files, TEST, IndexConfig(kind=kind), parts)
            out.append((kind, parts, size, seconds, held))
    return out


@query()
def throughput_report(spark: SparkSession, d: str) -> DataFrame:
    """Two kinds of index, whole and in three partitions: speed and memory."""
    rows = [(f"{k}/{p}", p, IndexConfig(kind=k).entry_bytes, h["index_bytes"], h["peak_bytes"], h["disk_reads"], round(size / 1e6 / sum(s.values()), 6)) for k, p, size, s, h in _sessions(spark, d)]
    return spark.createDataFrame(rows, "config string, partitions int, entry_bytes int, index_bytes long, peak_bytes long, disk_reads long, mb_per_s double")


@query()
def phase_shares(spark: SparkSession, d: str) -> DataFrame:
    rows = [(f"{k}/{p}", a, s) for k, p, _, seconds, _ in _sessions(spark, d) for a, s in seconds.items()]
    return metrics.phase_shares(spark.createDataFrame(rows, "config string, activity string, seconds double"), "config")


@query()
def cpu_shares(spark: SparkSession, d: str) -> DataFrame:
    """Busy seconds of chunking, hashing, lookups and compression as a share of all cores' time, by configuration."""
    cores = spark.sparkContext.defaultParallelism
    rows = [(f"{k}/{p}", h["busy_seconds"], h["wall_seconds"], cores, metrics.cpu_share(h["busy_seconds"], cores * h["wall_seconds"])) for k, p, _, _, h in _sessions(spark, d)]
    return spark.createDataFrame(rows, "config string, cpu_seconds double, wall_seconds double, cores int, cpu_share double")


@query()
def parallel_sessions(spark: SparkSession, d: str) -> DataFrame:
    """Total throughput of 1, 2 and 4 sessions at once, each over all documents."""
    files = materialise(_doc(spark, d).select("file_id", "server", "file_type", "content", "n_bytes"), "files")
    size = (files.agg(F.sum("n_bytes")).first()[0] or 0) / 1e6
    rows = []
    for n in (1, 2, 4):
        with ThreadPoolExecutor(n) as pool:
            wall = _clock(lambda n=n, pool=pool: list(pool.map(lambda _: dedup.savings(chunking.regression(files, TEST)).collect(), range(n))))
        rows.append((n, round(n * size / wall, 6)))
    return spark.createDataFrame(rows, "sessions int, total_mb_per_s double")


@query()
def ingest_against_throughput(spark: SparkSession, d: str) -> DataFrame:
    """The trace's mean write rate beside the throughput of one session."""
    files = materialise(_doc(spark, d).select("file_id", "server", "file_type", "content", "n_bytes"), "files")
    size = (files.agg(F.sum("n_bytes")).first()[0] or 0) / 1e6
    speed = size / _clock(lambda: dedup.savings(chunking.regression(files, TEST)).collect())
    daily = metrics.ingest_rate(_ingested(spark, d), "1 day").agg(F.avg("mb_per_s").alias("ingest_mb_per_s"))
    return daily.withColumn("session_mb_per_s", F.lit(speed)).withColumn("ratio", F.col("session_mb_per_s") / F.col("ingest_mb_per_s"))


def queries() -> dict[str, Query]:
    return {k: wraps(f)(f) for k, f in QUERIES.items()}


def oracle_sql() -> dict[str, str]:
    return dict(ORACLE)
