"""Reading and writing tables, edge lists and graph files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

EDGE_SCHEMA = "gid long, src long, dst long, elabel string, eweight double"
VERTEX_SCHEMA = "gid long, vid long, vlabel string, vweight double"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_edges(spark: SparkSession, path: str, fmt: str = "csv", schema: str = EDGE_SCHEMA) -> DataFrame:
    """Edge lists as csv (with a header), json (a record a line) or parquet, under a stated schema."""
    if fmt not in ("csv", "json", "jsonl", "parquet"):
        raise ValueError(f"no reader for {fmt}")
    reader = spark.read.schema(schema)
    return reader.option("header", True).csv(path) if fmt == "csv" else reader.parquet(path) if fmt == "parquet" else reader.json(path)


def write(frame: DataFrame, target: str, fmt: str = "parquet", partition_by: str | None = None) -> None:
    """To parquet, csv, json, or a temporary view."""
    if fmt == "view":
        frame.createOrReplaceTempView(target)
        return
    writer = frame.write.mode("overwrite")
    if partition_by:
        writer = writer.partitionBy(partition_by)
    (writer.option("header", True) if fmt == "csv" else writer).format(fmt).save(target)


def write_transactions(vertices: DataFrame, edges: DataFrame, path: str) -> None:
    """Graph files: each graph's lines `t # gid`, `v id label weight`, `e src dst label weight`, as one text block.

    A graph is one row of the text source, so files are cut between graphs only."""
    text = lambda *cols: F.concat_ws("\t", *(F.coalesce(c.cast("string"), F.lit("?")) for c in cols))
    v = vertices.groupBy("gid").agg(F.sort_array(F.collect_list(F.struct("vid", text(F.lit("v"), F.col("vid"), F.col("vlabel"), F.col("vweight")).alias("line")))).alias("vs"))
    e = edges.groupBy("gid").agg(F.sort_array(F.collect_list(F.struct("src", "dst", text(F.lit("e"), F.col("src"), F.col("dst"), F.col("elabel"), F.col("eweight")).alias("line")))).alias("es"))
    lines = F.concat(F.array(F.concat(F.lit("t\t#\t"), F.col("gid").cast("string"))), F.col("vs.line"), F.coalesce(F.col("es.line"), F.array().cast("array<string>")))
    v.join(e, "gid", "left").select(F.array_join(lines, "\n").alias("value")).write.mode("overwrite").option("lineSep", "\n\n").text(path)


def read_transactions(spark: SparkSession, path: str) -> tuple[DataFrame, DataFrame]:
    """(vertices, edges) of graph files as written above: blank lines part the graphs."""
    blocks = spark.read.option("lineSep", "\n\n").text(path).where("trim(value) <> ''")
    lines = blocks.select(F.split("value", "\n").alias("lines"))
    graph = lines.select(F.split(F.col("lines")[0], "\t")[2].cast("long").alias("gid"), F.explode("lines").alias("line")).select("gid", F.split("line", "\t").alias("f"))
    known = lambda k: F.when(F.col("f")[k] == "?", None).otherwise(F.col("f")[k])
    v = graph.where(F.col("f")[0] == "v").select("gid", F.col("f")[1].cast("long").alias("vid"), known(2).alias("vlabel"), known(3).cast("double").alias("vweight"))
    e = graph.where(F.col("f")[0] == "e").select("gid", F.col("f")[1].cast("long").alias("src"), F.col("f")[2].cast("long").alias("dst"), known(3).alias("elabel"), known(4).cast("double").alias("eweight"))
    return v, e


def score_matrix(spark: SparkSession, scores: dict[tuple[str, str], float], kind: str = "edge") -> DataFrame:
    """Label costs as a small table, both directions."""
    from ..functions.distance import score_table

    return spark.createDataFrame([(kind, a, b, s) for a, b, s in score_table(scores)], "kind string, from_label string, to_label string, score double")


def read_score_matrix(frame: DataFrame, kind: str = "edge") -> dict[tuple[str, str], float]:
    return {(r["from_label"], r["to_label"]): r["score"] for r in frame.where(F.col("kind") == kind).collect()}
