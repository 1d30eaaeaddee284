"""Sinks: result tables as Parquet, CSV, JSON or ORC, and streams of results."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F, types as T

FORMATS = ("parquet", "csv", "json", "orc")


def flat(df: DataFrame) -> DataFrame:
    """Columns that a text format can hold: binaries as hexadecimal, nested values as JSON."""
    out = df
    for f in df.schema.fields:
        if isinstance(f.dataType, T.BinaryType):
            out = out.withColumn(f.name, F.lower(F.hex(f.name)))
        elif isinstance(f.dataType, (T.ArrayType, T.MapType, T.StructType)):
            out = out.withColumn(f.name, F.to_json(f.name))
    return out


def export(df: DataFrame, path: str, kind: str = "parquet", by: tuple[str, ...] = (), rows_per_file: int = 0) -> None:
    """Write a table, partitioned by columns and with bounded files if asked for."""
    if kind not in FORMATS:
        raise ValueError(f"kind: must be one of {', '.join(FORMATS)}")
    writer = (flat(df) if kind == "csv" else df).write.mode("overwrite").partitionBy(*by)
    if rows_per_file:
        writer = writer.option("maxRecordsPerFile", rows_per_file)
    if kind == "csv":
        writer = writer.option("header", "true")
    writer.format(kind).save(path)
