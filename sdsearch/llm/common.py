"""Helpers shared by the operators of this subpackage: input columns, byte-bounded Arrow slices and shared storage."""

from __future__ import annotations

import atexit
import contextlib
import os
import re
import uuid
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Text bytes that an Arrow function handles at once; one longer text makes a slice of its own.
SLICE_BYTES = 8 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables, through Spark's own reader (any file system that Spark knows)."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def texts_of(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Only (doc_id, text) of the input, null texts as empty ones: other columns can neither clash nor be read."""
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))


def row_key(doc_id: Column, text: Column) -> Column:
    """128 bits that name a row by its id and text (a null id apart from any other, a null text as empty)."""
    return F.md5(F.concat(F.coalesce(doc_id.cast("string"), F.lit("-")), F.lit(":"), F.coalesce(text, F.lit(""))).cast("binary"))


def keep_rows(docs: DataFrame, keys: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The documents whose row key is in keys (row, each once), one for each: of rows that repeat id and text any stays.

    Documents move once: the join and the choice among repeated rows share one distribution by the key."""
    rows = docs.select(row_key(F.col(id_col).cast("long"), F.col(text_col)).alias("row"), F.struct(*(F.col(c) for c in docs.columns)).alias("held"))
    found = rows.join(keys, "row", "left_semi").groupBy("row").agg(F.first("held").alias("held"))
    return found.select(*(F.col("held")[c].alias(c) for c in docs.columns))


def remainder(id_col: str, modulus: int):
    """crc32 of the id written as text, modulo a number: the fixed split between learning and held-out rows."""
    return F.crc32(F.col(id_col).cast("string").cast("binary")) % F.lit(modulus)


def slices(batches: Iterator[pa.RecordBatch], column: str = "text", limit: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """The same rows in slices of about `limit` bytes of text."""
    for batch in batches:
        sizes = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_pylist()
        start = held = 0
        for row, n in enumerate(sizes):
            if held and held + n > limit:
                yield batch.slice(start, row - start)
                start, held = row, 0
            held += n
        if start < batch.num_rows:
            yield batch.slice(start)


def workspace(spark: SparkSession) -> str:
    """The shared folder named in spark.checkpoint.dir; one of our own only where the session names none and runs in
    one process, as in tests: on a cluster a folder of one machine would lose the tables."""
    named = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named
    if not (own := spark.sparkContext.getCheckpointDir()):
        if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the whole cluster shares")
        spark.sparkContext.setCheckpointDir(f"/tmp/checkpoints/{os.getpid()}")
        own = spark.sparkContext.getCheckpointDir()
    return own


def _delete(spark: SparkSession, path: str) -> None:
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


class Store:
    """Tables written once to the shared folder, so that a lost executor costs a reread and no recomputation.

    Tables that later plans still read stay until the driver ends; `drop` removes one at once."""

    def __init__(self, spark: SparkSession, label: str):
        self.spark, self.root, self.paths = spark, f"{workspace(spark)}/{label}-{uuid.uuid4().hex}", {}
        atexit.register(self.clear)

    def put(self, name: str, frame: DataFrame) -> DataFrame:
        path = f"{self.root}/{name}"
        frame.write.mode("overwrite").parquet(path)
        self.paths[name] = path
        return self.spark.read.schema(frame.schema).parquet(path)

    def drop(self, name: str) -> None:
        if path := self.paths.pop(name, None):
            _delete(self.spark, path)

    def clear(self) -> None:
        with contextlib.suppress(Exception):  # the JVM may have gone before the driver's Python
            _delete(self.spark, self.root)
