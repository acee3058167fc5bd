"""What several corpus operators need: durable tables in the shared folder, and checked broadcasts."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from collections.abc import Iterable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Most rows of a few numbers each that are ever broadcast; a larger side is joined by a shuffle.
BROADCAST_ROWS = 500_000


def portions(batches: Iterator[pd.DataFrame], rows: int = 1000) -> Iterator[pd.DataFrame]:
    """The rows of Arrow batches, fewer at a time, so that what a worker sends back stays small."""
    for batch in batches:
        for k in range(0, len(batch), rows):
            yield batch.iloc[k : k + rows].reset_index(drop=True)


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share, from spark.checkpoint.dir.

    Where the setting is absent a temporary folder serves, but only in local mode: on a cluster a
    folder of one machine would lose data, so that is an error.
    """
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    if spark.sparkContext.master != "local" and not spark.sparkContext.master.startswith("local["):
        raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
    own = getattr(spark.sparkContext, "_tagatlas_folder", None)
    if own is None:
        own = tempfile.mkdtemp(prefix="tagatlas-")
        spark.sparkContext._tagatlas_folder = own
        atexit.register(shutil.rmtree, own, ignore_errors=True)
    return f"file://{own}"


def own_folder(spark: SparkSession) -> str:
    """The part of the shared folder that this application writes to."""
    return f"{shared_folder(spark)}/tagatlas-{spark.sparkContext.applicationId}"


def fresh_path(spark: SparkSession, label: str) -> str:
    return f"{own_folder(spark)}/{label}-{uuid.uuid4().hex}"


def removed(spark: SparkSession, path: str) -> None:
    """Delete a file or folder of any store that Hadoop knows; one that isn't there is fine."""
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)


def cleared(spark: SparkSession) -> None:
    """Delete all that this application wrote to the shared folder, once its results have been read or stored."""
    removed(spark, own_folder(spark))


def written(df: DataFrame, label: str) -> DataFrame:
    """Run ``df`` once, keep it as Parquet in the shared folder, and return that table.

    This cuts the lineage: a lost executor costs the tasks it ran, not the steps before. No marker file of
    success is written: nothing reads it, and on a local folder the driver starts processes to set its mode.
    """
    spark = df.sparkSession
    path = fresh_path(spark, label)
    df.write.option("mapreduce.fileoutputcommitter.marksuccessfuljobs", "false").parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._tagatlas_path = path
    return out


def dropped(*tables: DataFrame) -> None:
    """Remove tables made by :func:`written` that nothing reads any more."""
    for table in tables:
        removed(table.sparkSession, table._tagatlas_path)


def unused(columns: Iterable[str], *stems: str) -> list[str]:
    """A name for each stem that no column has, whatever the case."""
    taken = {c.lower() for c in columns}
    out = []
    for name in stems:
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out


def small(df: DataFrame, rows: int | None = None, most: int = BROADCAST_ROWS) -> DataFrame:
    """``df`` with a broadcast hint if its counted rows stay within ``most``, else as it is."""
    n = df.count() if rows is None else rows
    return F.broadcast(df) if n <= most else df
