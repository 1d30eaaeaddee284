"""Fingerprints, cut walks and chunkers against hand examples, byte loops and properties."""

from __future__ import annotations

import hashlib
import math

import numpy as np
import pytest
from hypothesis import given, settings, strategies as st
from pyspark.sql import functions as F

from chunkspark.functions import cutwalk
from chunkspark.functions.fingerprint import byte_tables, levels, polynomial, rabin
from chunkspark.operators import chunking, metrics
from chunkspark.params import BY_BITS, PROD, TEST, TINY, ChunkParams, IndexConfig, PartitionPlan, irreducible
from chunkspark.sources import blocks, corpora

P = ChunkParams(bits=3, smin=4, smax=12, levels=2, window=1, degree=31)


def loop(window: bytes, degree: int = 31) -> int:
    """Remainder by long division, bit by bit."""
    poly, out = polynomial(degree), 0
    for byte in window:
        for i in range(7, -1, -1):
            out = out << 1 | byte >> i & 1
            if out >> degree:
                out ^= poly
    return out


def test_polynomial_is_irreducible():
    poly = polynomial(31)
    assert poly >> 31 == 1 and poly & 1
    for low in range(2, 1 << 9):  # no small factor
        a = poly
        while a.bit_length() >= low.bit_length():
            a ^= low << (a.bit_length() - low.bit_length())
        assert a
    assert irreducible(8, 0x1B) == 0x11B


@settings(max_examples=40, deadline=None)
@given(st.binary(min_size=0, max_size=200), st.sampled_from([1, 2, 3, 7, 16, 31, 48]))
def test_rabin_equals_long_division(data, window):
    got = rabin(np.frombuffer(data, np.uint8), window)
    assert got.tolist() == [loop(data[i : i + window]) for i in range(len(data) - window + 1)]


def test_byte_tables_add_up():
    data = bytes(range(40, 56))
    out = 0
    for j, byte in enumerate(reversed(data)):
        out ^= byte_tables(16, 31)[j][byte]
    assert out == loop(data)


def test_levels_refine_the_shortest_suffix():
    p = TEST.but(levels=4)
    h = np.arange(1 << 12, dtype=np.uint32)
    at, level = levels(h, p)
    want = {}
    for x in range(1 << 12):
        for i in range(5):
            m = (1 << 8 - i) - 1
            if x & m == p.pattern & m:
                want[x] = i
                break
    assert dict(zip(at.tolist(), level.tolist(), strict=True)) == want


def walk(n, cands, p):
    pos = np.array([c[0] for c in cands], np.int64)
    lev = np.array([c[1] for c in cands], np.int64)
    return cutwalk.indexed(n, pos, lev, p)


def test_hand_walk():
    cands = [(6, 2), (9, 1), (11, 2), (17, 0)]
    assert [(c[1], c[2]) for c in walk(30, cands, P)] == [(9, "reg1"), (8, "full"), (12, "forced"), (1, "eof")]
    assert [(c[1], c[2]) for c in walk(30, cands, P.basic)] == [(12, "forced"), (5, "full"), (12, "forced"), (1, "eof")]


def test_tie_goes_to_best_level_then_latest():
    p = ChunkParams(bits=3, smin=2, smax=10, levels=2, window=1)
    assert walk(40, [(4, 1), (7, 1), (8, 2)], p)[0][:3] == (0, 7, "reg1")


@pytest.mark.parametrize("n,want", [(0, []), (1, [(1, "eof")]), (4, [(4, "eof")]), (5, [(5, "eof")]), (12, [(12, "eof")]), (13, [(12, "forced"), (1, "eof")])])
def test_edges(n, want):
    assert [(c[1], c[2]) for c in walk(n, [], P)] == want


def test_limits_are_inclusive():
    assert walk(20, [(4, 0)], P)[0][:3] == (0, 4, "full")
    assert walk(20, [(12, 0)], P)[0][:3] == (0, 12, "full")
    assert walk(20, [(3, 0)], P)[0][2] == "forced"


@settings(max_examples=300, deadline=None)
@given(st.integers(0, 120), st.dictionaries(st.integers(1, 120), st.integers(0, 2), max_size=60), st.sampled_from([0, 1, 2]), st.sampled_from([0, 4]))
def test_streaming_walk_equals_indexed(n, found, k, smin):
    p = P.but(levels=k, smin=smin)
    cands = sorted((a, b) for a, b in found.items() if a <= n and b <= k)
    assert cutwalk.streaming(n, cands, p) == walk(n, cands, p)


@settings(max_examples=60, deadline=None)
@given(st.binary(max_size=4000), st.sampled_from([TINY, TEST, TEST.basic, TEST.but(levels=0, backup=2)]))
def test_chunks_tile_the_file(data, p):
    cuts = chunking.chunk_bytes(data, p)
    at = 0
    for i, (off, size, kind, _) in enumerate(cuts):
        assert off == at and size > 0
        at += size
        if i < len(cuts) - 1:
            assert p.smin <= size <= p.smax and kind != "eof"
        assert size <= p.smax
    assert at == len(data)


@pytest.mark.parametrize("data", [bytes(100_000), b"abc" * 30_000, bytes(range(64)) * 2000])
def test_periodic_content_is_cut_within_limits(data):
    assert all(c[1] <= TEST.smax for c in chunking.chunk_bytes(data, TEST))


def test_an_inserted_byte_moves_few_chunks():
    data = np.random.default_rng(7).integers(0, 256, 1 << 20, np.uint8).tobytes()
    name = lambda d: {hashlib.sha256(d[o : o + n]).digest() for o, n, *_ in chunking.chunk_bytes(d, TEST)}
    a, b = name(data), name(b"x" + data)
    assert len(a - b) <= 8


def test_no_level_is_basic_chunking():
    data = np.random.default_rng(3).integers(0, 256, 1 << 18, np.uint8).tobytes()
    assert chunking.chunk_bytes(data, TEST.but(levels=0)) == chunking.chunk_bytes(data, TEST.basic)


def test_forced_cuts_on_random_data():
    """The closed form holds for fresh windows; each level makes forced cuts rarer."""
    assert round(metrics.forced_probability(16, 0, 1 << 17), 4) == 0.1353
    assert round(metrics.forced_probability(16, 1, 1 << 17), 4) == 0.0183
    assert math.isclose(metrics.forced_probability(16, 4, 1 << 17), 1.27e-14, rel_tol=0.01)
    assert round(metrics.forced_probability(16, 0, 1 << 17, 32768), 4) == 0.2231
    rng, p = np.random.default_rng(5), ChunkParams(bits=8, smin=16, smax=512, window=16)
    got = []
    for k in (0, 1, 2):
        kinds = [chunking.chunk_bytes(rng.integers(0, 256, 513, np.uint8).tobytes(), p.but(levels=k))[0][2] for _ in range(3000)]
        got.append(kinds.count("forced") / len(kinds))
    for k, share in enumerate(got):
        want = metrics.forced_probability(8, k, 512, 16)
        assert abs(share - want) < 4 * math.sqrt(want * (1 - want) / 3000) + 1e-3


def test_relaxing_flattens_the_peak_at_the_maximum():
    data = np.random.default_rng(9).integers(0, 256, 4 << 20, np.uint8).tobytes()
    p = BY_BITS[10]
    basic, relaxed = (chunking.chunk_bytes(data, q) for q in (p.basic, p))
    at_max = lambda cuts: sum(c[1] == p.smax for c in cuts) / len(cuts)
    mean = lambda cuts: sum(c[1] for c in cuts) / len(cuts)
    assert at_max(relaxed) < 0.01 < 0.15 < at_max(basic)
    assert mean(relaxed) < mean(basic)
    assert abs(mean(basic) / metrics.expected_size(p) - 1) < 0.03


def test_operators_agree(spark, sf):
    files = corpora.doc(spark, sf)
    whole = chunking.regression(files, TEST).select("file_id", "seq", "off", "len", "hash", "cut_kind", "level")
    cut = chunking.blocked(blocks.split(files, 700, TEST.window - 1, TEST.smax), TEST).select(*whole.columns)
    assert whole.exceptAll(cut).count() == 0 and cut.exceptAll(whole).count() == 0
    back = whole.join(files, "file_id").filter(F.unhex(F.sha2(F.substring("content", F.col("off").cast("int") + 1, F.col("len")), 256)) != F.col("hash"))
    assert back.count() == 0


def test_null_and_empty_contents(spark):
    rows = [("a", "s", "t", None), ("b", "s", "t", b""), ("c", "s", "t", b"x")]
    files = spark.createDataFrame(rows, "file_id string, server string, file_type string, content binary")
    for f in (chunking.regression(files, TEST), chunking.fixed(files, 4), chunking.whole_file(files), chunking.unbounded(files, TEST), chunking.two_divisor(files, TEST, 2)):
        assert [r["file_id"] for r in f.collect()] == ["c"]
    assert chunking.regression(files.limit(0), TEST).count() == 0


def test_fixed_chunks_of_hand_example(spark):
    rows = [("A", "s", "t", b"xxyy"), ("B", "s", "t", b"yyxx"), ("C", "s", "t", b"xxxx")]
    files = spark.createDataFrame(rows, "file_id string, server string, file_type string, content binary")
    from chunkspark.operators import dedup

    r = dedup.savings(chunking.fixed(files, 2)).first()
    assert (r["n_chunks"], r["n_unique"], r["total_bytes"], r["unique_bytes"], round(r["savings"], 4)) == (6, 2, 12, 4, 0.6667)


def test_block_source_reads_a_folder(spark, tmp_path):
    data = np.random.default_rng(1).integers(0, 256, 50_000, np.uint8).tobytes()
    (tmp_path / "one.bin").write_bytes(data)
    (tmp_path / "two.bin").write_bytes(data[:1000])
    spark.dataSource.register(blocks.BlockSource)
    read = spark.read.format("file_blocks").option("path", str(tmp_path)).option("block_bytes", 4096).option("lead", TEST.window - 1).option("tail", TEST.smax).load()
    got = {(r["file_id"].rpartition("/")[2], r["off"], r["len"]) for r in chunking.blocked(read, TEST).collect()}
    want = {(n, c[0], c[1]) for n, d in (("one.bin", data), ("two.bin", data[:1000])) for c in chunking.chunk_bytes(d, TEST)}
    assert got == want


@pytest.mark.parametrize(
    "make,field",
    [
        (lambda: ChunkParams(smin=10), "smin"),
        (lambda: ChunkParams(smin=1 << 18), "smin"),
        (lambda: ChunkParams(bits=10), "bits"),
        (lambda: ChunkParams(levels=16), "levels"),
        (lambda: ChunkParams(smax=None), "levels"),
        (lambda: IndexConfig(kind="other"), "kind"),
        (lambda: PartitionPlan(ram_limit=3), "ram_limit"),
        (lambda: PartitionPlan(), "ram_limit"),
    ],
)
def test_wrong_parameters_name_their_field(make, field):
    with pytest.raises(ValueError, match=field):
        make()


def test_for_average():
    assert ChunkParams.for_average(65536) == PROD
