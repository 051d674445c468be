"""The experiments, on graph databases of the given tables. Each returns rows of measures."""

from __future__ import annotations

import functools
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import SearchConfig
from ..functions.distance import mutation
from ..operators import features as feat
from ..operators import index as ix
from ..operators.enumerate import Query
from ..operators.verify import finished, search
from ..sources import graphdb
from ..sources.graphdb import GraphDb
from ..sources.store import stored
from . import metrics, sampler
from .baselines import full_scan, shape_prune
from .search import plan, run

RESULT = "workload string, sigma double, setting string, qid long, y_struct long, y_filter long"


@functools.lru_cache(8)
def _prepared(spark: SparkSession, sf_dir: str, name: str, m: int) -> tuple[GraphDb, ix.FragmentIndex]:
    db = graphdb.ALL[name](spark, sf_dir).stored()
    return db, ix.build(db, feat.all_up_to(m), mutation(edge_only=True))


def counts(name: str, index: ix.FragmentIndex, queries: list[Query], configs: dict[str, SearchConfig]) -> DataFrame:
    """Rows of RESULT: candidates by shape alone and by the filter, for each query and setting."""
    spark = index.postings.sparkSession
    by_shape = metrics.y_struct(shape_prune(index, queries), queries)
    by_shape = stored(by_shape, "by_shape")
    out = spark.createDataFrame([], RESULT)
    for setting, config in configs.items():
        p = plan(index, queries, config)
        both = by_shape.join(metrics.y_filter(p.candidates, queries), "qid")
        out = out.unionByName(both.select(F.lit(name).alias("workload"), F.lit(float(config.sigma)).alias("sigma"), F.lit(setting).alias("setting"), "qid", "y_struct", "y_filter"))
    return out


def sweep_sigma(spark: SparkSession, sf_dir: str, edges: int = 16, count: int = 8, sigmas=(1, 2, 3, 4), m: int = 3, name: str = "basket", min_rare: int = 0) -> DataFrame:
    """Queries of so many edges, candidates by sigma (16 and 24 edges are the published sizes)."""
    db, index = _prepared(spark, sf_dir, name, m)
    queries = sampler.sample(db, edges, count, min_rare=min_rare)
    return counts(f"{name}_q{edges}", index, queries, {f"sigma={s}": SearchConfig(s, max_edges=m) for s in sigmas})


def sweep_lambda(spark: SparkSession, sf_dir: str, edges: int = 16, count: int = 6, lams=(0.0, 0.25, 0.5, 0.75, 1.0, 2.0, 10.0), m: int = 4, sigma: float = 2.0) -> DataFrame:
    db, index = _prepared(spark, sf_dir, "basket", m)
    queries = sampler.sample(db, edges, count, min_rare=5)
    return counts("lambda", index, queries, {f"lam={x}": SearchConfig(sigma, lam=x, max_edges=m, disjoint="edge") for x in lams})


def sweep_max_edges(spark: SparkSession, sf_dir: str, edges: int = 16, count: int = 6, ms=(1, 2, 3, 4), sigma: float = 1.0) -> DataFrame:
    """Fragments up to m edges; shape-only pruning uses the same shapes."""
    out = None
    for m in ms:
        db, index = _prepared(spark, sf_dir, "basket", m)
        queries = sampler.sample(db, edges, count, min_rare=5)
        one = counts("max_edges", index, queries, {f"m={m}": SearchConfig(sigma, max_edges=m)})
        out = one if out is None else out.unionByName(one)
    return out


def sweep_eps(spark: SparkSession, sf_dir: str, edges: int = 16, count: int = 6, m: int = 3, sigma: float = 2.0) -> DataFrame:
    db, index = _prepared(spark, sf_dir, "basket", m)
    queries = sampler.sample(db, edges, count, min_rare=2)
    return counts("eps", index, queries, {f"eps={e}": SearchConfig(sigma, eps=e * sigma, max_edges=m) for e in (0.0, 0.05, 0.1, 0.25)})


def partitions(spark: SparkSession, sf_dir: str, edges: int = 8, count: int = 6, m: int = 3, sigma: float = 2.0) -> DataFrame:
    """Ways to choose the partition, and what edges may share."""
    db, index = _prepared(spark, sf_dir, "basket", m)
    queries = sampler.sample(db, edges, count, min_rare=2)
    base = SearchConfig(sigma, max_edges=m)
    settings = {a: replace(base, algo=a) for a in ("greedy", "kset", "exact", "random", "single", "edges", "per_graph")}
    settings |= {"greedy/edge": replace(base, disjoint="edge")}
    return counts("partitions", index, queries, settings)


def even_labels(spark: SparkSession, sf_dir: str, edges: int = 16, count: int = 6, m: int = 3) -> DataFrame:
    return sweep_sigma(spark, sf_dir, edges, count, (1, 2, 3), m, "basket_flag")


def other_graphs(spark: SparkSession, sf_dir: str, count: int = 5) -> DataFrame:
    """Prose, dense trails and dialogs."""
    out = None
    for name, edges, m in (("prose", 12, 3), ("trail", 8, 2), ("dialog", 3, 2)):
        one = sweep_sigma(spark, sf_dir, edges, count, (1, 2), m, name)
        out = one if out is None else out.unionByName(one)
    return out


def vertex_labels(spark: SparkSession, sf_dir: str, edges: int = 8, count: int = 4, m: int = 2, sigma: float = 2.0) -> DataFrame:
    """With vertex labels counted the graphs differ more, so more are pruned."""
    db, plain = _prepared(spark, sf_dir, "basket", m)
    queries = sampler.sample(db, edges, count)
    both = ix.build(db, feat.all_up_to(m), mutation(use_v=True))
    one = counts("vertex_labels", plain, queries, {"edges": SearchConfig(sigma, max_edges=m)})
    return one.unionByName(counts("vertex_labels", both, queries, {"edges+vertices": SearchConfig(sigma, max_edges=m)}))


def feature_sets(spark: SparkSession, sf_dir: str, edges: int = 10, count: int = 5, m: int = 3, sigma: float = 2.0) -> DataFrame:
    db, _ = _prepared(spark, sf_dir, "basket", m)
    queries, out = sampler.sample(db, edges, count, min_rare=2), None
    for name in ("all_up_to", "paths", "frequent", "discriminative"):
        index = ix.build(db, feat.select(name, db, m), mutation(edge_only=True))
        one = counts("features", index, queries, {name: SearchConfig(sigma, max_edges=m, features=name)})
        out = one if out is None else out.unionByName(one)
    return out


def passages(spark: SparkSession, sf_dir: str, sigmas=(0, 1, 2), m: int = 3, max_steps: int = 20_000) -> DataFrame:
    """sigma, quality, qid, answers, nearest: for each benchmark passage, asked whole, the documents whose word graphs
    hold it within sigma and the least distance, by the documents' quality (null for documents without a label).

    Labels of edges and of vertices count, as a passage is to be located. The filter reads an index of edge labels,
    whose distances are never larger. What max_steps a graph cuts off is searched again to the end."""
    asked = graphdb.passage(spark, sf_dir).stored()
    queries, both = sampler.whole_graphs(asked), mutation(use_v=True)
    db, index = _prepared(spark, sf_dir, "prose", m)
    left = stored(plan(index, queries, SearchConfig(max(sigmas), max_edges=m)).candidates, "candidates")
    # answers within a smaller sigma are those of the largest that are near enough, as distances are exact
    first = search(left, db, queries, both, max(sigmas), max_steps=max_steps)
    found = stored(finished(first, db, queries, both, max(sigmas)).select("qid", "gid", "distance"), "found")
    labels = graphdb.table(spark, sf_dir, "labels").select(F.col("doc_id").alias("gid"), "quality").distinct()
    within = found.join(labels, "gid", "left").withColumn("sigma", F.explode(F.array(*[F.lit(float(s)) for s in sigmas]))).where("distance <= sigma")
    return within.groupBy("sigma", "quality", "qid").agg(F.countDistinct("gid").alias("answers"), F.min("distance").alias("nearest"))


def quality(spark: SparkSession, sf_dir: str, edges: int = 6, count: int = 4, m: int = 3, sigma: float = 1.0) -> DataFrame:
    """The filter against a full scan: nothing may be missed."""
    db, index = _prepared(spark, sf_dir, "basket", m)
    queries = sampler.sample(db, edges, count, min_rare=1)
    found = plan(index, queries, SearchConfig(sigma, max_edges=m)).candidates
    return metrics.filter_quality(found, full_scan(db, queries, index.distance, sigma), queries)


def large_answers(spark: SparkSession, sf_dir: str, edges: int, count: int = 2, m: int = 4, sigma: float = 1.0, max_steps: int = 20_000) -> DataFrame:
    """qid, gid, distance, complete of searches for large queries; what a first pass of max_steps a graph cuts off is searched
    again to the end."""
    db, index = _prepared(spark, sf_dir, "basket", m)
    queries = sampler.sample(db, edges, count, min_rare=5)
    first = run(db, index, queries, SearchConfig(sigma, max_edges=m, max_steps=max_steps))
    return finished(first, db, queries, index.distance, sigma).select("qid", "gid", "distance", "complete")


def timings(spark: SparkSession, sf_dir: str, edges: int = 16, count: int = 4, m: int = 3, sigma: float = 2.0) -> DataFrame:
    """stage, seconds: filtering and verifying a batch of queries, and the filter's share of a single query.

    Verifying is timed to the end: what a first pass of 200,000 steps a graph cuts off is searched again without a limit."""
    import time

    db, index = _prepared(spark, sf_dir, "basket", m)
    queries, config, rows = sampler.sample(db, edges, count, min_rare=2), SearchConfig(sigma, max_edges=m), []
    began = time.perf_counter()
    found = stored(plan(index, queries, config).candidates, "candidates")
    rows.append(("filter, a query of a batch", (time.perf_counter() - began) / max(1, len(queries))))
    began = time.perf_counter()
    first = search(found, db, queries, index.distance, sigma, max_steps=200_000)
    finished(first, db, queries, index.distance, sigma).write.format("noop").mode("overwrite").save()
    rows.append(("verify, a query of a batch", (time.perf_counter() - began) / max(1, len(queries))))
    rows.append(("filter, one query", metrics.timed(lambda: plan(index, queries[:1], config).candidates, 1)))
    return spark.createDataFrame(rows, "stage string, seconds double")


def reductions(spark: SparkSession, sf_dir: str, edges: int = 16, count: int = 8, sigmas=(1, 2, 4), m: int = 4) -> DataFrame:
    """Per group of queries and sigma: candidates by shape alone over candidates of the filter."""
    rows = stored(sweep_sigma(spark, sf_dir, edges, count, sigmas, m, min_rare=5), "rows")
    return metrics.reduction(rows, _prepared(spark, sf_dir, "basket", m)[1].n)


def run_metrics(rows: DataFrame, config: SearchConfig) -> DataFrame:
    """Rows of measures with every parameter that made them."""
    for name, value in config.echo().items():
        rows = rows.withColumn(f"p_{name}", F.lit(value))
    return rows
