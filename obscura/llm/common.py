"""Helpers that the operators of this subpackage share."""

from __future__ import annotations

import re
import tempfile
import uuid

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: ASCII white space, the only separators of words.
BLANKS = " \t\n\x0b\x0c\r"
#: Rows of one Arrow batch; bounds what a Python worker holds at a time.
BATCH_ROWS = 1000
#: Largest table that is broadcast, by the estimate of ``row_bytes``; beyond it Spark shuffles.
BROADCAST_BYTES = 64 << 20
#: Folders that ``settle`` has written in this process.
_WRITTEN: set[str] = set()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A test table, read through Spark whatever store it lies in."""
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(BATCH_ROWS))
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession, label: str) -> str:
    """A fresh folder that driver and executors share (``spark.checkpoint.dir``).

    Where that setting is absent, a local folder becomes the checkpoint directory of
    a session whose executors are threads of the driver, as in tests; on a cluster
    its absence is an error.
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
    if "://" not in top and not top.startswith("file:"):
        top = f"file://{top}"
    return f"{top.rstrip('/')}/{label}-{uuid.uuid4().hex}"


def settle(df: DataFrame, label: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: the lineage ends there."""
    path = shared_dir(df.sparkSession, label)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._settled = path
    _WRITTEN.add(path)
    return out


def _delete(spark: SparkSession, path: str) -> None:
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)
    _WRITTEN.discard(path)


def release(*settled: DataFrame) -> None:
    """Delete the folders of settled tables that nothing reads any more."""
    for df in settled:
        _delete(df.sparkSession, df._settled)


def sweep(spark: SparkSession) -> None:
    """Delete all that ``settle`` wrote in this process; call it when the results are written."""
    for path in list(_WRITTEN):
        _delete(spark, path)


def row_bytes(df: DataFrame) -> int:
    """Estimate of a row in a broadcast table: eight bytes a number, 32 any other value, and 32 of its own."""
    return 32 + sum(8 if t in ("bigint", "int", "double", "boolean") else 32 for _, t in df.dtypes)


def broadcast_if(df: DataFrame, rows: int) -> DataFrame:
    """Hint a broadcast where ``rows`` rows stay below ``BROADCAST_BYTES``; otherwise let Spark shuffle."""
    return F.broadcast(df) if rows * row_bytes(df) <= BROADCAST_BYTES else df


def join_groups(rows: DataFrame, groups: DataFrame, key: str, size: str, total: int) -> DataFrame:
    """Inner join of ``rows`` with ``groups``, which has one row for each ``key`` and the number of its rows in ``size``.

    Groups of so many of all ``total`` rows that only ``BROADCAST_BYTES`` of them can
    exist are broadcast, so that no task gets all rows of a hot key; the rest is shuffled.
    """
    least = max(1000, -(-total * row_bytes(groups) // BROADCAST_BYTES))
    hot = F.broadcast(groups.where(F.col(size) >= least))
    cold = rows.join(hot.select(key), key, "left_anti").join(groups.where(F.col(size) < least), key)
    return rows.join(hot, key).unionByName(cold)


def bounded_sample(df: DataFrame, key: str, content: str, rows: int) -> list:
    """``content`` of at most ``rows`` rows, chosen by the hash of ``key``.

    Only about three times as many rows pass the hash filter, whatever the table's
    size, so that what tasks send to the driver does not grow with the table.
    """
    total = df.count()
    h = F.xxhash64(key)
    some = df.select(content, h.alias("__h"))
    if total > 3 * rows:
        some = some.where(F.pmod(F.col("__h"), F.lit(total)) < 3 * rows)
    return [x[content] for x in some.orderBy("__h", content).limit(rows).collect()]


def text_or_empty(name: str = "text") -> Column:
    return F.coalesce(F.col(name).cast("string"), F.lit(""))


def batch(columns: dict[str, pa.Array | list], schema: pa.Schema) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays(
        [c if isinstance(c, pa.Array) else pa.array(c, schema.field(n).type) for n, c in columns.items()], schema=schema
    )
