"""Tables that a workload keeps between its steps, in the folder that driver and executors share."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def folder(spark: SparkSession) -> str:
    """The shared folder of spark.checkpoint.dir; where it is unset, a temporary one, in local mode alone."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return f"{found.rstrip('/')}/tagatlas-{spark.sparkContext.applicationId}"
    if spark.sparkContext.master != "local" and not spark.sparkContext.master.startswith("local["):
        raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
    own = getattr(spark.sparkContext, "_tagatlas_steps", None)
    if own is None:
        own = spark.sparkContext._tagatlas_steps = tempfile.mkdtemp(prefix="tagatlas-steps-")
        atexit.register(shutil.rmtree, own, ignore_errors=True)
    return f"file://{own}"


def kept(df: DataFrame) -> DataFrame:
    """Run ``df`` once and return it as a stored table: lineage and plan end there, and lost executors cost no more than their tasks."""
    path = f"{folder(df.sparkSession)}/step-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
