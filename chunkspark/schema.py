"""Schemas of the engine's tables. They are never inferred."""

from __future__ import annotations

import pyarrow as pa

FILES = "file_id string, server string, file_type string, path string, content binary, n_bytes long"
CHUNKS = "file_id string, server string, file_type string, seq int, off long, len int, hash binary, cut_kind string, level int"
BLOCKS = "file_id string, server string, file_type string, n_bytes long, block_no int, block_off long, bytes binary, lead binary, tail binary"
EXTENTS = "file_id string, off long, len int, bytes binary, write_seq long"
MERGE_LOG = "dup_partition string, dup_id long, keep_partition string, keep_id long, hash binary"

ARROW_CHUNKS = pa.schema(
    [
        ("file_id", pa.string()),
        ("server", pa.string()),
        ("file_type", pa.string()),
        ("seq", pa.int32()),
        ("off", pa.int64()),
        ("len", pa.int32()),
        ("hash", pa.binary()),
        ("cut_kind", pa.string()),
        ("level", pa.int32()),
    ]
)
