"""Which shapes an index holds."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import skeleton as S
from ..sources.graphdb import GraphDb, packing
from ..sources.store import stored
from . import grower


def all_up_to(m: int) -> list[S.Skeleton]:
    return list(S.catalogue(m))


def paths(m: int) -> list[S.Skeleton]:
    return [s for s in S.catalogue(m) if s.kind == "path"]


def rings(m: int) -> list[S.Skeleton]:
    return [s for s in S.catalogue(m) if s.kind == "ring"]


def support(db: GraphDb, skeletons) -> DataFrame:
    """class_key, gid of each shape that a graph holds."""
    return numbers(db, skeletons).select("class_key", "gid")


def numbers(db: GraphDb, skeletons) -> DataFrame:
    """class_key, gid, n: how many images of each shape a graph holds."""
    packed, made = packing(db)
    return grower.counts(packed, skeletons, made)


def subshapes(s: S.Skeleton) -> set[str]:
    """Connected shapes with one edge less."""
    out = set()
    for k in range(s.n_e):
        rest = [e for n, e in enumerate(s.edges) if n != k]
        if rest and S.connected(rest):
            out.add(S.code_matrix(rest))
    return out


def frequent(db: GraphDb, min_support: float, max_edges: int, growing: bool = False) -> list[tuple[S.Skeleton, int]]:
    """Shapes that at least a share of the graphs hold, with their support, level by level: a shape is counted only if
    all its subshapes are frequent. growing: the share rises with the size, from none at one edge to min_support."""
    n = db.count()
    out, alive = [], None
    for m in range(1, max_edges + 1):
        level = [s for s in S.catalogue(max_edges) if s.n_e == m and (alive is None or subshapes(s) <= alive)]
        if not level:
            break
        least = (min_support * m / max_edges if growing else min_support) * n
        counted = {r["class_key"]: r["n"] for r in support(db, level).groupBy("class_key").agg(F.count("*").alias("n")).collect()}
        kept = [(s, counted.get(s.class_key, 0)) for s in level if counted.get(s.class_key, 0) >= max(1, least)]
        out += kept
        alive = {s.class_key for s, _ in kept}
    return out


def discriminative(db: GraphDb, skeletons, gamma: float = 1.5) -> list[S.Skeleton]:
    """Shapes whose graphs are at least gamma times fewer than those that hold all of its chosen subshapes.

    Shapes are taken by size; the sets are compared by one count over (class_key, gid) pairs each."""
    by = {s.class_key: s for s in skeletons}
    pairs = stored(support(db, skeletons), "support")
    sizes = {r["class_key"]: r["n"] for r in pairs.groupBy("class_key").agg(F.count("*").alias("n")).collect()}
    n, chosen = db.count(), []
    below: dict[str, set[str]] = {}
    for s in sorted(by.values(), key=lambda s: (s.n_e, s.class_key)):
        below[s.class_key] = set().union(*({k} | below.get(k, set()) for k in subshapes(s))) if s.n_e > 1 else set()
        inside = [k for k in below[s.class_key] if k in {c.class_key for c in chosen}]
        own = sizes.get(s.class_key, 0)
        if not own:
            continue
        both = pairs.where(F.col("class_key").isin(inside)).groupBy("gid").count().where(F.col("count") == len(inside)).count() if inside else n
        if s.n_e == 1 or both / own >= gamma:
            chosen.append(s)
    return chosen


def estimate_rows(db: GraphDb, m: int, fraction: float = 0.1, seed: int = 42) -> dict[int, int]:
    """Expected occurrences by number of edges, scaled up from a sample of graphs: what an index of m edges would hold."""
    sizes = {s.class_key: s.n_e for s in S.catalogue(m)}
    out = dict.fromkeys(range(1, m + 1), 0)
    for r in numbers(db.sample(fraction, seed), S.catalogue(m)).groupBy("class_key").agg(F.sum("n").alias("n")).collect():
        out[sizes[r["class_key"]]] += int(r["n"] / fraction)
    return out


def select(name: str, db: GraphDb, m: int) -> list[S.Skeleton]:
    if name == "all_up_to":
        return all_up_to(m)
    if name == "paths":
        return paths(m)
    if name == "rings":
        return rings(m)
    if name == "frequent":
        return [s for s, _ in frequent(db, 0.1, m)]
    if name == "discriminative":
        return discriminative(db, all_up_to(m))
    raise ValueError(f"no features {name}")
