"""SQL surface: table functions over bytes, scalar functions, and views.

    SELECT d.doc_id, c.* FROM documents d, LATERAL chunk_regression(encode(text, 'UTF-8'), 8, 128, 512, 4) c"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, functions as F, types as T

from chunkspark.functions.fingerprint import levels
from chunkspark.operators.chunking import chunk_bytes
from chunkspark.params import ChunkParams

_ROW = "seq int, off bigint, len int, hash binary, cut_kind string, level int"


def _params(bits: int, smin: int, smax: int, k: int) -> ChunkParams:
    return ChunkParams(bits=bits, smin=smin, smax=smax, levels=k, window=min(48, smin) or 48)


class ChunkRegression:
    def eval(self, content: bytes, bits: int, smin: int, smax: int, k: int) -> Iterator[tuple]:
        raw = bytes(content or b"")
        for seq, (off, size, kind, level) in enumerate(chunk_bytes(raw, _params(bits, smin, smax, k))):
            yield seq, off, size, hashlib.sha256(raw[off : off + size]).digest(), kind, level


class ChunkFixed:
    def eval(self, content: bytes, size: int) -> Iterator[tuple]:
        raw = bytes(content or b"")
        for seq, off in enumerate(range(0, len(raw), size)):
            part = raw[off : off + size]
            yield seq, off, len(part), hashlib.sha256(part).digest(), "fixed" if off + size < len(raw) else "eof", -1


def register(spark: SparkSession) -> None:
    """Register chunk_regression, chunk_fixed (table functions), chunk_level and forced_probability."""
    spark.udtf.register("chunk_regression", F.udtf(ChunkRegression, returnType=_ROW))
    spark.udtf.register("chunk_fixed", F.udtf(ChunkFixed, returnType=_ROW))

    @F.pandas_udf(T.IntegerType())
    def chunk_level(h: pd.Series, bits: pd.Series, k: pd.Series) -> pd.Series:
        """Level of a fingerprint under the default pattern, or null."""
        b, n = int(bits.iloc[0]), int(k.iloc[0])
        p = ChunkParams(bits=b, smin=0, smax=1 << b + 1, levels=n)
        at, level = levels(h.to_numpy(np.int64).astype(np.uint32), p)
        out = pd.Series([None] * len(h), dtype="Int32")
        out.iloc[at] = level
        return out

    spark.udf.register("chunk_level", chunk_level)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION forced_probability(bits INT, k INT, smax BIGINT, smin BIGINT) RETURNS DOUBLE RETURN exp(-(smax - smin) / power(2.0D, bits - k))")


def views(chunks: DataFrame, prefix: str = "chunk") -> None:
    """Temporary views <prefix>_all, <prefix>_unique and <prefix>_savings of chunk metadata."""
    from chunkspark.operators import dedup

    chunks.createOrReplaceTempView(f"{prefix}_all")
    dedup.unique(chunks).createOrReplaceTempView(f"{prefix}_unique")
    dedup.savings(chunks, "file_type").createOrReplaceTempView(f"{prefix}_savings")
