"""Intermediate tables in the folder that the cluster shares: short plans, and a reread if an executor is lost."""

from __future__ import annotations

import atexit
import contextlib
import os
import re
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_ROOTS: dict[str, str] = {}


def workspace(spark: SparkSession) -> str:
    """What spark.checkpoint.dir names; a folder of our own only where the session names none and runs in one process, as
    in tests: on a cluster a folder of one machine would lose the tables."""
    named = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.sparkContext.getCheckpointDir()
    if not named:
        if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the whole cluster shares")
        spark.sparkContext.setCheckpointDir(f"/tmp/checkpoints/{os.getpid()}")
        named = spark.sparkContext.getCheckpointDir()
    return named


def _clear(spark: SparkSession, root: str) -> None:
    with contextlib.suppress(Exception):  # the JVM may have gone before the driver's Python
        where = spark._jvm.org.apache.hadoop.fs.Path(root)
        where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def stored(frame: DataFrame, name: str = "table", by: str | None = None) -> DataFrame:
    """The same rows, written and read again; the files go when the driver ends.

    by: a column of few values that the files are parted by, so that a filter on it reads its part alone. Rows meet by
    it before, in tasks of even size, so that a part has few files."""
    spark = frame.sparkSession
    app = spark.sparkContext.applicationId
    if app not in _ROOTS:
        _ROOTS[app] = f"{workspace(spark)}/graphs-{uuid.uuid4().hex}"
        atexit.register(_clear, spark, _ROOTS[app])
    path = f"{_ROOTS[app]}/{name}-{uuid.uuid4().hex}"
    if by is None:
        frame.write.parquet(path)
        return spark.read.schema(frame.schema).parquet(path)
    frame.hint("rebalance", F.col(by)).write.partitionBy(by).parquet(path)
    return spark.read.schema(frame.schema).parquet(path).select(*frame.columns)
