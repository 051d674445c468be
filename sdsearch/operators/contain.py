"""Containment without a threshold: by shape, by shape and labels, and of whole graphs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import skeleton as S
from ..functions.distance import Distance, mutation
from ..sources.graphdb import GraphDb
from .enumerate import Query
from .verify import search


def _all_pairs(db: GraphDb, queries: list[Query]) -> DataFrame:
    """Every graph with every query; queries are a handful."""
    qids = F.explode(F.array(*[F.lit(q.qid).cast("long") for q in queries])).alias("qid")
    return db.gids().select("gid", qids)


def by_shape(q: Query, db: GraphDb) -> DataFrame:
    """gid of graphs that hold the shape: the search stops at its first image."""
    return search(_all_pairs(db, [q]), db, [q], mutation(), shape_only=True).select("gid")


def with_labels(q: Query, db: GraphDb, vertices: bool = False) -> DataFrame:
    """gid of graphs that hold the shape with equal labels."""
    return search(_all_pairs(db, [q]), db, [q], mutation(use_v=vertices), 0.0).select("gid")


def whole_graph(q: Query, db: GraphDb, d: Distance | None = None, sigma: float = 0.0) -> DataFrame:
    """gid, distance of graphs of the query's own shape and size within sigma. Sizes sieve before any search."""
    n_v, n_e = len({v for e in q.ends for v in e}), len(q.edges)
    sizes = db.vertices.groupBy("gid").agg(F.count("*").alias("n_v")).join(db.edges.groupBy("gid").agg(F.count("*").alias("n_e")), "gid")
    alike = sizes.where((F.col("n_v") == n_v) & (F.col("n_e") == n_e)).select(F.lit(q.qid).cast("long").alias("qid"), "gid")
    # a non-induced image of all edges in a graph with no others is an isomorphism
    return search(alike, db, [q], d or mutation(), sigma).select("gid", "distance")


def same_class(a, b) -> bool:
    return S.same_class(a, b)
