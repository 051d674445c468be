"""Independent sets of large weight in the overlap graph: greedy, in sets of k, in parallel rounds, and exact."""

from __future__ import annotations

import random as _random
from collections.abc import Iterator
from itertools import combinations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.store import workspace

Weights = dict[int, float]
Neighbours = dict[int, set[int]]


def _rank(w: Weights, size: dict[int, int] | None):
    """Heavier first, then more edges, then smaller number."""
    return lambda f: (-w[f], -(size or {}).get(f, 0), f)


def greedy(w: Weights, near: Neighbours, size: dict[int, int] | None = None) -> list[int]:
    """Sorting once is enough: a node is taken unless a heavier taken one is beside it."""
    out: list[int] = []
    barred: set[int] = set()
    for f in sorted(w, key=_rank(w, size)):
        if f not in barred:
            out.append(f)
            barred |= near.get(f, set())
    return out


def rounds(w: Weights, near: Neighbours, size: dict[int, int] | None = None) -> list[int]:
    """The same set by rounds: every live node that outranks all its live neighbours joins at once."""
    rank = {f: k for k, f in enumerate(sorted(w, key=_rank(w, size)))}
    live, out = set(w), []
    while live:
        win = {f for f in live if all(rank[f] < rank[g] for g in near.get(f, set()) & live)}
        out += sorted(win, key=rank.__getitem__)
        live -= win.union(*(near.get(f, set()) for f in win))
    return sorted(out, key=rank.__getitem__)


def kset_greedy(w: Weights, near: Neighbours, k: int = 2, size: dict[int, int] | None = None) -> list[int]:
    """Each round takes the heaviest independent set of at most k live nodes."""
    live, out = sorted(w, key=_rank(w, size)), []
    while live:
        best, total = (live[0],), w[live[0]]
        for m in range(2, min(k, len(live)) + 1):
            # a set of m can't beat the best if even m of the heaviest don't
            for group in combinations(live, m):
                if w[group[0]] * m <= total:
                    break
                s = sum(w[f] for f in group)
                if s > total and all(b not in near.get(a, set()) for a, b in combinations(group, 2)):
                    best, total = group, s
        out += best
        gone = set(best).union(*(near.get(f, set()) for f in best))
        live = [f for f in live if f not in gone]
    return out


def exact(w: Weights, near: Neighbours) -> list[int]:
    """The heaviest independent set, by branch and bound on components."""
    best: list[int] = []

    def solve(live: list[int]) -> tuple[float, list[int]]:
        if not live:
            return 0.0, []
        inside = set(live)
        top = max(live, key=lambda f: (len(near.get(f, set()) & inside), w[f], -f))
        beside = near.get(top, set()) & inside
        if not beside:  # no edges are left
            return sum(w[f] for f in live), list(live)
        part, todo = {top}, [top]
        while todo:
            for g in near.get(todo.pop(), set()) & inside:
                if g not in part:
                    part.add(g)
                    todo.append(g)
        if len(part) < len(live):
            a, b = solve([f for f in live if f in part]), solve([f for f in live if f not in part])
            return a[0] + b[0], a[1] + b[1]
        with_top = solve([f for f in live if f != top and f not in beside])
        without = solve([f for f in live if f != top]) if sum(w[f] for f in live if f != top) > with_top[0] + w[top] else (-1.0, [])
        return (with_top[0] + w[top], [top, *with_top[1]]) if with_top[0] + w[top] >= without[0] else without

    best = solve(sorted(w, key=lambda f: (-w[f], f)))[1]
    return sorted(best)


def random_set(w: Weights, near: Neighbours, seed: int = 42) -> list[int]:
    """A maximal independent set in random order: a floor to compare with."""
    order = sorted(w)
    _random.Random(seed).shuffle(order)
    out, barred = [], set()
    for f in order:
        if f not in barred:
            out.append(f)
            barred |= near.get(f, set())
    return out


def weight(w: Weights, chosen) -> float:
    return sum(w[f] for f in chosen)


def independent(chosen, near: Neighbours) -> bool:
    return all(b not in near.get(a, set()) for a, b in combinations(chosen, 2))


def optimality_ratio(w: Weights, near: Neighbours, chosen) -> float:
    best = weight(w, exact(w, near))
    return weight(w, chosen) / best if best else 1.0


def choose(algo: str, w: Weights, near: Neighbours, size: dict[int, int] | None = None, k: int = 2, seed: int = 42) -> list[int]:
    if algo == "greedy":
        return greedy(w, near, size)
    if algo == "rounds":
        return rounds(w, near, size)
    if algo == "kset":
        return kset_greedy(w, near, k, size)
    if algo == "exact":
        return exact(w, near)
    if algo == "random":
        return random_set(w, near, seed)
    if algo == "single":
        return sorted(w, key=_rank(w, size))[:1]
    if algo == "edges":
        return greedy({f: x for f, x in w.items() if (size or {}).get(f) == 1}, near, size)
    raise ValueError(f"no way {algo} to choose a partition")


def grouped(nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """qid and own, a query's nodes as structs (fid, w, n_e, near): a row a query. nodes: qid, fid, w, n_e; edges: qid, fa, fb.

    A row is one query's fragments, which its size bounds, not the database's."""
    beside = edges.select("qid", F.col("fa").alias("fid"), F.col("fb").alias("other")).unionByName(edges.select("qid", F.col("fb").alias("fid"), F.col("fa").alias("other")))
    listed = nodes.join(beside.groupBy("qid", "fid").agg(F.collect_list("other").alias("near")), ["qid", "fid"], "left")
    return listed.groupBy("qid").agg(F.collect_list(F.struct("fid", "w", "n_e", "near")).alias("own"))


def each_query(groups: DataFrame, solve, schema: str) -> DataFrame:
    """What solve(w, near, size) lists for each query of `grouped`, as rows of qid and the schema's columns."""
    names = ["qid", *(c.split()[0] for c in schema.split(", "))]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            out = []
            for qid, own in zip(batch["qid"], batch["own"], strict=True):
                near = {int(x["fid"]): set() if x["near"] is None else {int(y) for y in x["near"]} for x in own}
                rows = solve({int(x["fid"]): float(x["w"]) for x in own}, near, {int(x["fid"]): int(x["n_e"]) for x in own})
                out += [(qid, *r) for r in rows]
            yield pd.DataFrame(out, columns=names)

    return groups.mapInPandas(run, f"qid long, {schema}")


def choose_batch(nodes: DataFrame, edges: DataFrame, algo: str = "greedy", k: int = 2) -> DataFrame:
    """qid, fid of the chosen fragments of every query. nodes: qid, fid, w, n_e; edges: qid, fa, fb."""
    return each_query(grouped(nodes, edges), lambda w, near, size: [(f,) for f in choose(algo, w, near, size, k)], "fid int")


def greedy_rounds(nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """The greedy set by rounds over tables: every node that outranks all its live neighbours joins at once.

    nodes: qid, fid, w, n_e; edges: qid, fa, fb. Rounds are checkpointed, each is a few joins."""
    spark = nodes.sparkSession
    if spark.sparkContext.getCheckpointDir() is None:
        spark.sparkContext.setCheckpointDir(workspace(spark))
    order = Window.partitionBy("qid").orderBy(F.desc("w"), F.desc("n_e"), "fid")
    live = nodes.withColumn("r", F.row_number().over(order)).select("qid", "fid", "r").checkpoint()
    links = edges.select("qid", F.col("fa").alias("a"), F.col("fb").alias("b")).unionByName(edges.select("qid", F.col("fb").alias("a"), F.col("fa").alias("b"))).checkpoint()
    chosen = None
    while True:  # the first live node of a query always wins, so rounds end
        ranked = live.select("qid", F.col("fid").alias("b"), F.col("r").alias("rb"))
        best = links.join(ranked, ["qid", "b"]).groupBy("qid", F.col("a").alias("fid")).agg(F.min("rb").alias("first"))
        win = live.join(best, ["qid", "fid"], "left").where("first is null or r < first").select("qid", "fid").checkpoint()
        chosen = win if chosen is None else chosen.unionByName(win)
        gone = win.unionByName(links.join(win.select("qid", F.col("fid").alias("a")), ["qid", "a"], "left_semi").select("qid", F.col("b").alias("fid")))
        live = live.join(gone, ["qid", "fid"], "left_anti").checkpoint()
        if live.isEmpty():
            return chosen


def gadget(w: dict[int, float], edges: list[tuple[int, int]]) -> tuple[list[tuple[int, int]], dict[int, list[tuple[int, int]]]]:
    """A query graph and a ring for each node, such that rings share a vertex exactly where nodes are linked: its
    heaviest disjoint rings are the heaviest independent set. Nodes with fewer than three links get vertices of their own."""
    shared = {frozenset(e): k for k, e in enumerate(sorted(map(tuple, map(sorted, edges))))}
    fresh, rings = len(shared), {}
    for n in sorted(w):
        corners = [k for e, k in sorted(shared.items(), key=lambda x: x[1]) if n in e]
        while len(corners) < 3:
            corners.append(fresh)
            fresh += 1
        rings[n] = []
        for k, a in enumerate(corners):  # a middle vertex on each side keeps rings edge-disjoint
            b = corners[(k + 1) % len(corners)]
            rings[n] += [(a, fresh), (fresh, b)]
            fresh += 1
    return sorted({tuple(sorted(e)) for r in rings.values() for e in r}), rings
