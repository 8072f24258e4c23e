"""Writers: tables go under the folder that driver and executors share."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession, label: str) -> str:
    """A fresh folder under ``spark.checkpoint.dir``.

    Where that is unset, a local one serves a session whose executors are threads of
    the driver, as in tests; on a cluster it is an error.
    """
    top = spark.conf.get("spark.checkpoint.dir", None)
    if not top:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        if held.isEmpty():
            if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
                raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
            spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="obscura-"))
            held = spark.sparkContext._jsc.sc().getCheckpointDir()
        top = held.get()
    return f"{top.rstrip('/')}/{label}-{uuid.uuid4().hex}"


def settled(df: DataFrame, label: str) -> DataFrame:
    """``df`` written to the shared folder and read back: computed once, and its lineage ends there."""
    path = shared_folder(df.sparkSession, label)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._settled = path
    return out


def removed(*frames: DataFrame) -> None:
    """Delete the folders of settled tables that nothing reads any more."""
    for df in frames:
        where = df.sparkSession._jvm.org.apache.hadoop.fs.Path(df._settled)
        where.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(where, True)


def overwrite_partitions(df: DataFrame, path: str, column: str) -> None:
    """Replace only the partitions of ``path`` that ``df`` has rows of; running it again changes nothing."""
    df.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy(column).parquet(path)


def write_partitioned(df: DataFrame, label: str, column: str) -> str:
    path = shared_folder(df.sparkSession, label)
    df.write.partitionBy(column).parquet(path)
    return path


def round_trip(df: DataFrame, kind: str) -> DataFrame:
    """Write as ``kind`` and read back with the schema given."""
    path = shared_folder(df.sparkSession, kind)
    df.write.format(kind).save(path)
    return df.sparkSession.read.schema(df.schema).format(kind).load(path)


def bucketed(df: DataFrame, label: str, key: str, buckets: int = 8) -> DataFrame:
    """``df`` as an external table in sorted buckets of ``key``, under the shared folder."""
    name = f"obscura_{label}_{uuid.uuid4().hex}"
    df.write.bucketBy(buckets, key).sortBy(key).option("path", shared_folder(df.sparkSession, label)).saveAsTable(name)
    return df.sparkSession.table(name)
