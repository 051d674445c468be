"""What the search is compared with: a full scan, pruning by shape alone, the best partition of each graph, ablations."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import replace

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StructField, StructType

from ..config import SearchConfig
from ..operators import mwis, overlap
from ..operators.contain import _all_pairs
from ..operators.enumerate import Fragment, Query, query_fragments
from ..operators.index import FragmentIndex
from ..operators.verify import search
from ..sources.graphdb import GraphDb
from .search import Plan, plan


def full_scan(db: GraphDb, queries: list[Query], distance, sigma: float = float("inf")) -> DataFrame:
    """qid, gid, distance by superposing each query on every graph."""
    return search(_all_pairs(db, queries), db, queries, distance, sigma).select("qid", "gid", "distance")


def shape_prune(index: FragmentIndex, queries: list[Query], db: GraphDb | None = None, exact: bool = False, max_edges: int = 99) -> DataFrame:
    """qid, gid of graphs that hold every indexed shape of the query, labels aside; exact: that hold the query's shape."""
    spark = index.postings.sparkSession
    rows = sorted({(q.qid, f.class_key) for q in queries for f in query_fragments(q, index.skeletons, index.distance, 1, min(max_edges, index.max_edges))})
    wanted = spark.createDataFrame(rows, "qid long, class_key string")
    held = index.postings.where(F.col("class_key").isin(sorted({k for _, k in rows}))).select("class_key", "gid").distinct().join(F.broadcast(wanted), "class_key")
    need = wanted.groupBy("qid").agg(F.count("*").alias("need"))
    out = held.groupBy("qid", "gid").agg(F.count("*").alias("have")).join(F.broadcast(need), "qid").where("have = need").select("qid", "gid")
    bare = [q.qid for q in queries if q.qid not in {r[0] for r in rows}]
    if bare:
        out = out.unionByName(index.graphs.select(F.explode(F.array(*[F.lit(k).cast("long") for k in bare])).alias("qid"), "gid"))
    return search(out, db, queries, index.distance, shape_only=True).select("qid", "gid") if exact else out


def per_graph_bounds(dist: DataFrame, inside: DataFrame, fragments: dict[int, list[Fragment]], probe_of: dict, config: SearchConfig) -> DataFrame:
    """qid, gid, lower_bound under the best partition for each graph, its own distances being the weights."""
    near = {qid: overlap.neighbours(fs, config.disjoint) for qid, fs in fragments.items()}
    probe = {qid: {f.fid: probe_of[f.class_key, f.vec] for f in fs} for qid, fs in fragments.items()}
    wanted = dist.sparkSession.createDataFrame([(qid, p) for qid, own in probe.items() for p in sorted(set(own.values()))], "qid long, probe int")
    # zero distances weigh nothing in a partition; many graphs have equal distances, which are solved once
    reached = dist.where("d > 0").join(F.broadcast(wanted), "probe").groupBy("qid", "gid").agg(F.sort_array(F.collect_list(F.struct("probe", "d"))).alias("own"))
    apart = reached.select("qid", "own").distinct().repartition(4 * dist.sparkSession.sparkContext.defaultParallelism, "qid", "own")

    def solve(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            bounds = []
            for qid, own in zip(batch["qid"], batch["own"], strict=True):
                d = {int(x["probe"]): float(x["d"]) for x in own}
                w = {f: d[p] for f, p in probe[qid].items() if p in d}
                bounds.append(mwis.weight(w, mwis.exact(w, {f: near[qid][f] & set(w) for f in w})))
            yield batch.assign(lower_bound=pd.Series(bounds, dtype=float))

    best = apart.mapInPandas(solve, StructType([*apart.schema, StructField("lower_bound", DoubleType())]))
    bounded = reached.join(best, ["qid", "own"]).select("qid", "gid", "lower_bound")
    return inside.join(bounded, ["qid", "gid"], "left").select("qid", "gid", F.coalesce("lower_bound", F.lit(0.0)).alias("lower_bound"))


def ablation(name: str, index: FragmentIndex, queries: list[Query], config: SearchConfig) -> DataFrame:
    """Candidates of a part of the filter, or of another way to choose the partition.

    intersect_only, bound_only, or a name of SearchConfig.algo."""
    if name == "intersect_only":
        return plan(index, queries, config).intersection
    if name == "bound_only":
        return bound_only(plan(index, queries, config), index, config)
    return plan(index, queries, replace(config, algo=name)).candidates.select("qid", "gid")


def bound_only(p: Plan, index: FragmentIndex, config: SearchConfig) -> DataFrame:
    """qid, gid whose bound is within sigma, a graph that a chosen fragment doesn't reach counting as beyond it."""
    spark = index.postings.sparkSession
    rows = [(qid, p.probe_of[f.class_key, f.vec]) for qid, fs in p.chosen.items() for f in fs]
    everything = index.graphs.select(F.explode(F.array(*[F.lit(k).cast("long") for k in p.fragments])).alias("qid"), "gid")
    if not rows:
        return everything
    part = spark.createDataFrame(rows, "qid long, probe int")
    need = part.groupBy("qid").agg(F.count("*").alias("need"))
    sums = p.dist.join(F.broadcast(part), "probe").groupBy("qid", "gid").agg(F.sum("d").alias("b"), F.count("*").alias("have"))
    kept = everything.join(F.broadcast(need), "qid", "left").join(sums, ["qid", "gid"], "left")
    return kept.where(F.col("need").isNull() | ((F.col("have") == F.col("need")) & config.within(F.col("b")))).select("qid", "gid")
