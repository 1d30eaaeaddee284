"""Session helpers: a local session for tests and benches, and lineage cuts that survive lost executors."""

from __future__ import annotations

import gc
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def local_session(cores: str | int = "*", shuffle_partitions: int = 8, memory: str = "8g") -> SparkSession:
    """A local session with the settings the engine expects (UTC, adaptive execution, Arrow)."""
    return (
        SparkSession.builder.master(f"local[{cores}]")
        .config("spark.driver.memory", memory)
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.sql.adaptive.enabled", "true")
        .config("spark.sql.execution.arrow.pyspark.enabled", "true")
        .config("spark.sql.shuffle.partitions", str(shuffle_partitions))
        .getOrCreate()
    )


def shared_dir(spark: SparkSession) -> str:
    """The folder that the driver and all executors share: spark.checkpoint.dir, or the checkpoint
    folder already set on the context. Only a local master may fall back to a temporary folder."""
    sc = spark.sparkContext
    found = spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not found:
        if not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        found = tempfile.mkdtemp(prefix="chunkspark-")
        sc.setCheckpointDir(found)
    return found.rstrip("/")


_MADE: dict[str, None] = {}
_PATH = "_written_by_materialise"


def materialise(df: DataFrame, label: str = "table") -> DataFrame:
    """Cut lineage with a Parquet table in the shared folder and read it back.

    Unlike a cached or locally checkpointed frame, the table is still there after executors are lost;
    unlike an RDD checkpoint it is compressed and column-pruned."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _MADE[path] = None
    out = spark.read.schema(df.schema).parquet(path)
    setattr(out, _PATH, path)
    return out


def _delete(spark: SparkSession, path: str) -> bool:
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def discard(df: DataFrame) -> None:
    """Delete a table that `materialise` wrote, once nothing that is still to be computed reads it."""
    path = getattr(df, _PATH, None)
    if path in _MADE:
        del _MADE[path]
        _delete(df.sparkSession, path)


def tidy(spark: SparkSession) -> None:
    """Let the driver go of finished jobs, between the steps of a query of many: of their plans, and with these of their
    broadcasts and of the shuffle files on executors, which Spark drops only as the driver collects its garbage. Java then
    gives the heap it has no use for back to the system. Nothing that is still referred to is lost."""
    gc.collect()  # Python's frames hold Java's plans
    spark.sparkContext._jvm.System.gc()


def release(spark: SparkSession) -> int:
    """Delete the tables that `materialise` wrote in this process; call it once results are stored. Returns
    how many there were."""
    made = list(_MADE)
    _MADE.clear()
    return sum(_delete(spark, path) for path in made)
