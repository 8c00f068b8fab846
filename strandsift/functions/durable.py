"""Tables written to the folder that all executors share, to cut lineage."""

import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

#: Open scopes, innermost last; each lists the folders written in it.
_SCOPES: list[list[tuple[SparkSession, str]]] = []


def shared_dir(spark: SparkSession) -> str:
    """The session's checkpoint folder; in local mode one of our own where none is set, as in tests. On a cluster it must be set."""
    found = spark.sparkContext.getCheckpointDir() or spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="strandsift-"))
        found = spark.sparkContext.getCheckpointDir()
    return found.rstrip("/")


def durable(df: DataFrame, row_group_bytes: int | None = None) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back.

    The copy survives lost executors, and is deleted when its ``scope`` or else the session ends. Small row groups let
    scans for a few rows pass over the others.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/stage-{uuid.uuid4().hex}"
    writer = df.write.option("parquet.block.size", row_group_bytes) if row_group_bytes else df.write
    writer.parquet(path)
    if _SCOPES:
        _SCOPES[-1].append((spark, path))
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(at)
    return spark.read.schema(df.schema).parquet(path)


@contextmanager
def scope(*, keep: int = 0) -> Iterator[None]:
    """Deletes the tables written inside once it ends, but for the last ``keep`` of them, which go to the scope around it.

    What was made inside must have been read by then.
    """
    _SCOPES.append([])
    try:
        yield
    finally:
        written = _SCOPES.pop()
        gone, kept = (written[:-keep], written[-keep:]) if keep else (written, [])
        for spark, path in gone:
            at = spark._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)
        if _SCOPES:
            _SCOPES[-1].extend(kept)
