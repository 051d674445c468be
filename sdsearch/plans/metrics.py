"""What a search costs and how well it filters."""

from __future__ import annotations

import statistics
import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import SearchConfig
from ..operators import mwis, overlap
from ..operators.enumerate import Query
from ..operators.index import FragmentIndex
from .search import Plan

#: Bounds of the groups of queries by how many graphs shape-only pruning leaves, as shares of the database (fixed
#: values: 300, 750, 1,500, 3,000, 5,000 and 10,000 of 10,000).
GROUPS = (0.03, 0.075, 0.15, 0.30, 0.50, 1.0)


def per_query(found: DataFrame, queries: list[Query], name: str) -> DataFrame:
    """qid and a count of graphs, zero where there is none."""
    qids = found.sparkSession.createDataFrame([(q.qid,) for q in queries], "qid long")
    return F.broadcast(qids).join(found.groupBy("qid").agg(F.countDistinct("gid").alias(name)), "qid", "left").select("qid", F.coalesce(name, F.lit(0)).cast("long").alias(name))


def y_struct(found: DataFrame, queries: list[Query]) -> DataFrame:
    return per_query(found, queries, "y_struct")


def y_filter(found: DataFrame, queries: list[Query]) -> DataFrame:
    return per_query(found, queries, "y_filter")


def group_of(column, n: int):
    """Number of the group, from 0, of a count out of n."""
    out = F.lit(len(GROUPS) - 1)
    for k in range(len(GROUPS) - 1, -1, -1):
        out = F.when(column <= F.lit(GROUPS[k] * n), F.lit(k)).otherwise(out)
    return out


def by_group(counts: DataFrame, n: int) -> DataFrame:
    """grp, queries, and means of y_struct and y_filter. counts: qid, y_struct, y_filter and maybe sigma."""
    keys = ["grp"] + (["sigma"] if "sigma" in counts.columns else [])
    return counts.withColumn("grp", group_of(F.col("y_struct"), n)).groupBy(*keys).agg(F.count("*").alias("queries"), F.avg("y_struct").alias("mean_struct"), F.avg("y_filter").alias("mean_filter"))


def reduction(counts: DataFrame, n: int) -> DataFrame:
    """Per group: mean of y_struct over mean of y_filter, and the mean of the ratios; null where nothing is left."""
    keys = ["grp"] + (["sigma"] if "sigma" in counts.columns else [])
    zero_safe = lambda a, b: F.when(b > 0, a / b)
    g = counts.withColumn("grp", group_of(F.col("y_struct"), n)).withColumn("r", zero_safe(F.col("y_struct"), F.col("y_filter")))
    return g.groupBy(*keys).agg(F.count("*").alias("queries"), zero_safe(F.avg("y_struct"), F.avg("y_filter")).alias("ratio_of_means"), F.avg("r").alias("mean_of_ratios"))


def timed(action: Callable[[], DataFrame], repeats: int = 3) -> float:
    """Median seconds of producing all rows of a result."""
    took = []
    for _ in range(repeats):
        began = time.perf_counter()
        action().write.format("noop").mode("overwrite").save()
        took.append(time.perf_counter() - began)
    return statistics.median(took)


def filter_quality(candidates: DataFrame, answers: DataFrame, queries: list[Query]) -> DataFrame:
    """qid, y_filter, n_answers, false_dismissals (must be 0), false_candidates. answers: by full scan."""
    key = ["qid", "gid"]
    missed = answers.select(*key).join(candidates.select(*key), key, "left_anti")
    spare = candidates.select(*key).join(answers.select(*key), key, "left_anti")
    out = per_query(candidates, queries, "y_filter")
    for name, part in (("n_answers", answers), ("false_dismissals", missed), ("false_candidates", spare)):
        out = out.join(per_query(part, queries, name), "qid")
    return out


def drop_causes(plan: Plan, by_shape: DataFrame, graphs: DataFrame, queries: list[Query]) -> DataFrame:
    """qid, shape (graphs without an indexed shape of the query), distance (others that are not candidates), kept."""
    n = graphs.count()
    out = per_query(by_shape, queries, "held").join(per_query(plan.candidates, queries, "kept"), "qid")
    return out.select("qid", (F.lit(n) - F.col("held")).alias("shape"), (F.col("held") - F.col("kept")).alias("distance"), "kept")


def tightness(candidates: DataFrame, answers: DataFrame) -> DataFrame:
    """qid, gid, bound over distance of each answer with a positive distance."""
    return candidates.join(answers.where("distance > 0").select("qid", "gid", "distance"), ["qid", "gid"]).select("qid", "gid", (F.col("lower_bound") / F.col("distance")).alias("tightness"))


def partition_report(p: Plan, config: SearchConfig) -> list[dict]:
    """Per query: fragments, probes, chosen ones, their weight, and the share of the optimum they reach."""
    out = []
    for qid, fs in sorted(p.fragments.items()):
        w = {f.fid: p.weights.get(p.probe_of.get((f.class_key, f.vec)), 0.0) for f in fs}
        near = overlap.neighbours(fs, config.disjoint)
        live = {k: x for k, x in w.items() if x > 0}
        picked = [f.fid for f in p.chosen.get(qid, [])]
        out.append({"qid": qid, "fragments": len(fs), "probes": len(p.probes(qid)), "chosen": len(picked), "weight": mwis.weight(w, picked), "ratio": mwis.optimality_ratio(live, near, picked) if live and len(live) <= 60 else None})
    return out


def index_size(index: FragmentIndex) -> dict[str, int]:
    return {"skeletons": len(index.skeletons), "vectors": index.dictionary.count(), "postings": index.postings.count()}
