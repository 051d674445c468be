"""Which fragments of a query share vertices or edges."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .enumerate import Fragment


def shares(a: Fragment, b: Fragment, mode: str = "vertex") -> bool:
    return bool(set(a.vset) & set(b.vset)) if mode == "vertex" else bool(set(a.eset) & set(b.eset))


def neighbours(fragments: list[Fragment], mode: str = "vertex") -> dict[int, set[int]]:
    """The overlap graph of one query, through an index from vertex (or edge) to fragments."""
    at: dict = {}
    for f in fragments:
        for x in f.vset if mode == "vertex" else f.eset:
            at.setdefault(x, set()).add(f.fid)
    return {f.fid: set().union(*(at[x] for x in (f.vset if mode == "vertex" else f.eset))) - {f.fid} for f in fragments}


def build(fragments: DataFrame, mode: str = "vertex") -> DataFrame:
    """qid, fa, fb (fa < fb): by an equi-join on shared vertices or edges, not on all pairs."""
    part = F.explode("vset" if mode == "vertex" else "eset").alias("x")
    one = fragments.select("qid", F.col("fid").alias("fa"), part)
    two = fragments.select("qid", F.col("fid").alias("fb"), part)
    return one.join(two, ["qid", "x"]).where("fa < fb").select("qid", "fa", "fb").distinct()


def is_partition(fragments: list[Fragment], mode: str = "vertex") -> bool:
    """No two share anything."""
    return all(not n for n in neighbours(fragments, mode).values())


def is_partition_frame(fragments: DataFrame, mode: str = "vertex") -> DataFrame:
    """qid, valid."""
    part = F.explode("vset" if mode == "vertex" else "eset").alias("x")
    twice = fragments.select("qid", part).groupBy("qid", "x").count().groupBy("qid").agg((F.max("count") <= 1).alias("valid"))
    return twice


def size_bound(query_size: int, least_fragment: int) -> int:
    """Largest number of disjoint fragments that a query of this many vertices (or edges) can hold."""
    return query_size // max(1, least_fragment)
