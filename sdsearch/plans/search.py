"""The search: range queries of all fragments, intersection, weights, partition, bound, and verification.

The filter reads the index only. A batch of queries is one plan: fragments that are alike, in one query or several,
are asked once, and what comes to the driver are the weights of distinct fragments, whose number the queries bound."""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import SearchConfig
from ..operators import mwis, overlap, rangequery, selectivity
from ..operators.contain import by_shape
from ..operators.enumerate import Fragment, Query, query_fragments
from ..operators.index import FragmentIndex
from ..operators.verify import joins, search
from ..sources.graphdb import GraphDb
from ..sources.store import stored


@dataclass(frozen=True)
class Plan:
    """What a filter has worked out: fragments, their probes and weights, the chosen partition, and the tables."""

    fragments: dict[int, list[Fragment]]
    probe_of: dict[tuple, int]
    weights: dict[int, float]
    chosen: dict[int, list[Fragment]]
    dist: DataFrame | None
    intersection: DataFrame
    candidates: DataFrame

    def probes(self, qid: int) -> set[int]:
        return {self.probe_of[f.class_key, f.vec] for f in self.fragments[qid]}


def _rows(spark, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def intersect_all(dist: DataFrame, wanted: DataFrame, how: str = "count") -> DataFrame:
    """qid, gid of graphs that every probe of a query reaches. wanted: qid, probe (few rows, broadcast).

    count: one aggregation; semi: a chain of semi-joins, rarest probe first, that stops being read once empty."""
    if how == "semi":
        counts = {r["probe"]: r["count"] for r in dist.groupBy("probe").count().collect()}
        by: dict[int, list[int]] = {}
        for r in wanted.collect():
            by.setdefault(r["qid"], []).append(r["probe"])
        out = None
        for qid, own in sorted(by.items()):
            own.sort(key=lambda p: (counts.get(p, 0), p))
            one = dist.where(F.col("probe") == own[0]).select("gid")
            for p in own[1:]:
                one = one.join(dist.where(F.col("probe") == p).select("gid"), "gid", "left_semi")
            one = one.select(F.lit(qid).cast("long").alias("qid"), "gid")
            out = one if out is None else out.unionByName(one)
        return out
    sizes = wanted.groupBy("qid").agg(F.count("*").alias("need"))
    hit = dist.repartition("gid").join(F.broadcast(wanted), "probe").groupBy("qid", "gid").agg(F.count("*").alias("have"))
    return hit.join(F.broadcast(sizes), "qid").where("have = need").select("qid", "gid")


def lower_bound(dist: DataFrame, partition: DataFrame, inside: DataFrame) -> DataFrame:
    """qid, gid, lower_bound: the sum over a query's chosen fragments, for the graphs inside.

    partition: qid, probe, times (how many chosen fragments are that probe)."""
    parts = dist.join(F.broadcast(partition), "probe").groupBy("qid", "gid").agg(F.sum(F.col("d") * F.col("times")).alias("lower_bound"))
    return inside.join(parts, ["qid", "gid"], "left").select("qid", "gid", F.coalesce("lower_bound", F.lit(0.0)).alias("lower_bound"))


def bounded_intersection(dist: DataFrame, wanted: DataFrame) -> DataFrame:
    """qid, gid, lower_bound of graphs that every probe of a query reaches: both in one aggregation.

    wanted: qid, probe, times (how many chosen fragments are that probe, maybe none), need (probes of the query)."""
    # moved by graph before a row becomes one a query, which the aggregation then need not move
    sums = dist.repartition("gid").join(F.broadcast(wanted), "probe").groupBy("qid", "gid").agg(F.count("*").alias("have"), F.max("need").alias("need"), F.sum(F.col("d") * F.col("times")).alias("lower_bound"))
    return sums.where("have = need").select("qid", "gid", "lower_bound")


def choose_partition(fragments: list[Fragment], w: dict[int, float], config: SearchConfig) -> list[Fragment]:
    """w: weight by fid. Fragments of no weight add nothing to a bound and are left out."""
    live = {f.fid: f for f in fragments if w.get(f.fid, 0.0) > 0}
    near = overlap.neighbours(list(live.values()), config.disjoint)
    picked = mwis.choose(config.algo, {k: w[k] for k in live}, near, {k: len(f.eset) for k, f in live.items()}, config.k, config.seed)
    return [live[k] for k in picked]


def plan(index: FragmentIndex, queries: list[Query], config: SearchConfig) -> Plan:
    if config.disjoint == "edge" and index.distance.use_v:
        raise ValueError("fragments that share vertices charge vertex costs twice: the bound would lose answers")
    spark, n = index.postings.sparkSession, index.n
    fragments = {q.qid: query_fragments(q, index.skeletons, index.distance, config.min_edges, config.max_edges) for q in queries}
    empty = [q.qid for q in queries if not fragments[q.qid]]
    probe_of = rangequery.probes([f for fs in fragments.values() for f in fs])
    if config.sigma < 0:
        none = _rows(spark, [], "qid long, gid long")
        return Plan(fragments, probe_of, {}, {q.qid: [] for q in queries}, None, none, none.withColumn("lower_bound", F.lit(0.0)))
    everything = index.graphs.select(F.explode(F.array(*[F.lit(k).cast("long") for k in empty])).alias("qid"), "gid") if empty else _rows(spark, [], "qid long, gid long")
    if not probe_of:
        return Plan(fragments, {}, {}, {q.qid: [] for q in queries}, None, everything, everything.withColumn("lower_bound", F.lit(0.0)))
    known: dict[int, float] = {}
    if config.planner == "catalogue":  # weights are known beforehand, so that weak fragments are not even asked
        table = index.tables["catalog"]
        found = {(r["class_key"], tuple(r["vec"])): r["w"] for r in selectivity.from_catalog(table, n, config.sigma, config.lam).collect()}
        known = {p: found.get(key, config.lam * config.sigma) for key, p in probe_of.items() if key in found}
        if config.eps is not None:
            weak = {p for p, x in known.items() if x <= config.eps}
            fragments = {qid: [f for f in fs if probe_of[f.class_key, f.vec] not in weak] for qid, fs in fragments.items()}
            lost = [qid for qid, fs in fragments.items() if not fs and qid not in empty]
            if lost:
                everything = everything.unionByName(index.graphs.select(F.explode(F.array(*[F.lit(k).cast("long") for k in lost])).alias("qid"), "gid"))
    left = {(f.class_key, f.vec) for fs in fragments.values() for f in fs}
    asked = {key: p for key, p in probe_of.items() if key in left}
    dist = rangequery.fragment_distance(index, asked, config.sigma, config.index_kind) if asked else _rows(spark, [], "probe int, gid long, d double")
    dist = stored(dist, "dist")
    # probes that reach no graph have no row: they weigh the cutoff
    weights = dict.fromkeys(asked.values(), float(config.lam * config.sigma)) if n else dict.fromkeys(asked.values(), 0.0)
    weights |= {r["probe"]: r["w"] for r in selectivity.weights(dist, n, config.sigma, config.lam).collect()} if asked else {}
    if config.eps is not None:
        kept = {qid: [f for f in fs if weights[probe_of[f.class_key, f.vec]] > config.eps] for qid, fs in fragments.items()}
        lost = [qid for qid, fs in kept.items() if not fs and fragments[qid]]
        fragments = kept
        if lost:
            everything = everything.unionByName(index.graphs.select(F.explode(F.array(*[F.lit(k).cast("long") for k in lost])).alias("qid"), "gid"))
    wanted = [(qid, p) for qid, fs in fragments.items() for p in sorted({probe_of[f.class_key, f.vec] for f in fs})]
    inside = intersect_all(dist, _rows(spark, wanted, "qid long, probe int")) if wanted else _rows(spark, [], "qid long, gid long")
    inside = inside.unionByName(everything)
    chosen = {qid: choose_partition(fs, {f.fid: weights[probe_of[f.class_key, f.vec]] for f in fs}, config) if config.algo != "per_graph" else [] for qid, fs in fragments.items()}
    times: dict[tuple[int, int], int] = {}
    for qid, fs in chosen.items():
        for f in fs:
            key = (qid, probe_of[f.class_key, f.vec])
            times[key] = times.get(key, 0) + 1
    if config.algo == "per_graph":
        from .baselines import per_graph_bounds

        bounded = per_graph_bounds(dist, inside, fragments, probe_of, config)
    else:
        need = Counter(qid for qid, _ in wanted)
        bounded = bounded_intersection(dist, _rows(spark, [(qid, p, times.get((qid, p), 0), need[qid]) for qid, p in wanted], "qid long, probe int, times int, need long"))
        bounded = bounded.unionByName(everything.withColumn("lower_bound", F.lit(0.0)))
    return Plan(fragments, probe_of, weights, chosen, dist, inside, bounded.where(config.within(F.col("lower_bound"))))


def candidates(index: FragmentIndex, queries: list[Query], config: SearchConfig) -> DataFrame:
    """qid, gid, lower_bound: what the filter leaves."""
    return plan(index, queries, config).candidates


def run(db: GraphDb, index: FragmentIndex, queries: list[Query], config: SearchConfig) -> DataFrame:
    """qid, gid, distance, mapping, complete: filter, then verify."""
    found = candidates(index, queries, config)
    if config.verify == "none":
        return found
    if config.verify == "joins":
        out = None
        for q in queries:
            one = joins(db, q, index.distance, config.sigma, found.where(F.col("qid") == q.qid)).select(F.lit(q.qid).cast("long").alias("qid"), "gid", "distance")
            out = one if out is None else out.unionByName(one)
        return out.where(config.within(F.col("distance")))
    return search(found, db, queries, index.distance, config.sigma, config.strict, config.max_steps)


def top_k(db: GraphDb, index: FragmentIndex, q: Query, k: int, start: float = 0.0, step: float = 1.0) -> DataFrame:
    """gid, distance of the k closest graphs that hold the shape, ties by id; all of them if they are fewer.

    sigma rises until k are found, or as many as hold the shape, whatever the costs are."""
    sigma, holding = start, None
    while True:
        found = stored(run(db, index, [q], SearchConfig(sigma, max_edges=index.max_edges)).select("gid", "distance"), "found")
        n = found.count()
        if n < k and holding is None:
            holding = by_shape(q, db).count()
        if n >= k or n >= holding:
            return found.orderBy("distance", "gid").limit(k)
        sigma = max(sigma + step, sigma * 2)
