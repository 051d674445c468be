"""Occurrences of shapes in graphs, by joins from a shape or by growth within a graph, and fragments of a query."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import skeleton as S
from ..functions.distance import Distance
from ..sources.graphdb import GraphDb, pack, packing, symmetric
from . import grower


def by_pattern(db: GraphDb, sk: S.Skeleton, once: bool = False) -> DataFrame:
    """gid, v0.., l0.. and w0..: the embeddings of a shape (labels and weights of its edges); once: one of each image.

    Grown within packed graphs: whatever the shape, rows are shuffled once at most, to pack them."""
    return grower.occurrences(pack(db), sk, once)


def by_joins(edges: DataFrame, sk: S.Skeleton, once: bool = False) -> DataFrame:
    """The same by one join a further edge on gid and a known vertex: declarative, and for graphs too large for a row.

    Spark moves both sides for each join, as keys differ, so its cost is a shuffle of all partial embeddings an edge."""
    # a join condition on an alias can't drop columns before the next join; names are made unique instead
    sym = symmetric(edges)
    order = sk.join_order()
    asked = sk.orderings() if once else []
    known: set[int] = set()

    def step(k: int) -> DataFrame:
        return sym.select(F.col("gid").alias(f"g_{k}"), F.col("u").alias(f"u_{k}"), F.col("v").alias(f"t_{k}"), F.col("elabel").alias(f"l{k}"), F.col("eweight").alias(f"w{k}"))

    out = None
    for k, fresh in order:
        a, b = sk.edges[k]
        if out is None:
            out = step(k).select(F.col(f"g_{k}").alias("gid"), F.col(f"u_{k}").alias(f"v{a}"), F.col(f"t_{k}").alias(f"v{b}"), f"l{k}", f"w{k}")
            new = [a, b]
        else:
            if a not in known:
                a, b = b, a
            on = (F.col("gid") == F.col(f"g_{k}")) & (F.col(f"v{a}") == F.col(f"u_{k}"))
            if fresh:
                for c in sorted(known - {a}):
                    on &= F.col(f"t_{k}") != F.col(f"v{c}")
                out = out.join(step(k), on).withColumnRenamed(f"t_{k}", f"v{b}").drop(f"g_{k}", f"u_{k}")
                new = [b]
            else:
                out = out.join(step(k), on & (F.col(f"v{b}") == F.col(f"t_{k}"))).drop(f"g_{k}", f"u_{k}", f"t_{k}")
                new = []
        known |= set(new)
        for x, y in asked:
            if x in known and y in known and (x in new or y in new):
                out = out.where(F.col(f"v{x}") < F.col(f"v{y}"))
    names = ["gid", *(f"v{i}" for i in range(sk.n_v)), *(f"l{i}" for i in range(sk.n_e)), *(f"w{i}" for i in range(sk.n_e))]
    return out.select(*names)


def with_vertex_values(db: GraphDb, emb: DataFrame, sk: S.Skeleton) -> DataFrame:
    """Adds vl0.. and vw0..: labels and weights of the image's vertices."""
    out = emb
    for i in range(sk.n_v):
        own = db.vertices.select(F.col("gid").alias(f"g_{i}"), F.col("vid").alias(f"vid_{i}"), F.col("vlabel").alias(f"vl{i}"), F.col("vweight").alias(f"vw{i}"))
        out = out.join(own, (F.col("gid") == F.col(f"g_{i}")) & (F.col(f"v{i}") == F.col(f"vid_{i}"))).drop(f"g_{i}", f"vid_{i}")
    return out


def vector(sk: S.Skeleton, d: Distance) -> Column:
    """The values a distance reads, of one embedding: edges in the shape's order, then vertices."""
    e = [F.col(f"{'w' if d.numeric else 'l'}{i}") for i in range(sk.n_e)] if d.use_e else []
    v = [F.col(f"{'vw' if d.numeric else 'vl'}{i}") for i in range(sk.n_v)] if d.use_v else []
    return F.array(*e, *v)


def least_vector(vec: Column, sk: S.Skeleton, d: Distance) -> Column:
    """The smallest of a vector's rearrangements by the shape's automorphisms."""
    perms = sk.perms(d.use_e, d.use_v)
    return F.array_min(F.array(*[F.array(*[vec[i] for i in p]) for p in perms])) if len(perms) > 1 else vec


def embeddings(db: GraphDb, sk: S.Skeleton, d: Distance, once: bool = False) -> DataFrame:
    emb = by_joins(db.edges, sk, once)
    return with_vertex_values(db, emb, sk) if d.use_v else emb


def to_images(db: GraphDb, sk: S.Skeleton, d: Distance) -> DataFrame:
    """class_key, gid, vec: a row an image (edge set), with its least vector, by joins."""
    one = embeddings(db, sk, d, once=True).withColumn("raw", vector(sk, d))
    return one.select(F.lit(sk.class_key).alias("class_key"), "gid", least_vector(F.col("raw"), sk, d).alias("vec"))


def images(db: GraphDb, skeletons, d: Distance) -> DataFrame:
    """class_key, gid, vec, n_occ: the least vectors of several shapes' images in each graph, with how many have them."""
    packed, made = packing(db)
    return grower.images(packed, skeletons, d, made)


def connected_edge_sets(edges: list[tuple], max_edges: int) -> Iterator[tuple[int, ...]]:
    """Each connected set of at most max_edges edges (numbers into the list) once, level by level."""
    at: dict = {}
    for k, (a, b) in enumerate(edges):
        at.setdefault(a, []).append(k)
        at.setdefault(b, []).append(k)
    beside = [sorted({j for v in e for j in at[v]} - {k}) for k, e in enumerate(edges)]
    level = {(k,) for k in range(len(edges))}
    for size in range(1, max_edges + 1):
        yield from sorted(level)
        level = {tuple(sorted((*s, j))) for s in level for k in s for j in beside[k] if j not in s} if size < max_edges else set()


def by_growth(graphs: DataFrame, max_edges: int, min_edges: int = 1) -> DataFrame:
    """class_key, gid, eset of each connected edge set of each packed graph, without a shuffle."""

    def grow(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for gid, es in zip(batch["gid"], batch["es"], strict=True):
                ends = [(int(e["src"]), int(e["dst"])) for e in es]
                rows = []
                for s in connected_edge_sets(ends, max_edges):
                    if len(s) >= min_edges:
                        rows.append((S.code_matrix([ends[k] for k in s]), gid, list(s)))
                    if len(rows) >= 5000:
                        yield pd.DataFrame(rows, columns=["class_key", "gid", "eset"])
                        rows = []
                if rows:
                    yield pd.DataFrame(rows, columns=["class_key", "gid", "eset"])

    return graphs.select("gid", "es").mapInPandas(grow, "class_key string, gid long, eset array<int>")


@dataclass(frozen=True)
class Query:
    """A query graph: edges (a, b, label, weight) and optionally {vertex: (label, weight)}."""

    qid: int
    edges: tuple[tuple, ...]
    vertices: tuple[tuple, ...] = ()

    def __post_init__(self):
        if not self.edges:
            raise ValueError("a query needs an edge")

    def vertex(self, v) -> tuple:
        return dict((x[0], x[1:]) for x in self.vertices).get(v, ("?", 0.0))

    @property
    def ends(self) -> list[tuple]:
        return [(e[0], e[1]) for e in self.edges]


def make_query(qid: int, edges: list[tuple], vertices: dict | None = None) -> Query:
    """From (a, b, label) or (a, b, label, weight); labels of vertices as {v: label} or {v: (label, weight)}."""
    full = tuple((*e, 0.0) if len(e) == 3 else tuple(e) for e in edges)
    return Query(qid, full, tuple((v, *(x if isinstance(x, tuple) else (x, 0.0))) for v, x in sorted((vertices or {}).items())))


@dataclass(frozen=True)
class Fragment:
    qid: int
    fid: int
    class_key: str
    vset: tuple
    eset: tuple
    vec: tuple


def fragment_vector(q: Query, sk: S.Skeleton, vertices: list, edges: list[int], d: Distance) -> tuple:
    at = 3 if d.numeric else 2
    e = [q.edges[k][at] for k in edges] if d.use_e else []
    v = [q.vertex(x)[1 if d.numeric else 0] for x in vertices] if d.use_v else []
    return tuple(e + v)


def least_of(vec: tuple, sk: S.Skeleton, d: Distance) -> tuple:
    return min(tuple(vec[i] for i in p) for p in sk.perms(d.use_e, d.use_v))


def expand(vec: tuple, sk: S.Skeleton, d: Distance) -> list[tuple]:
    """All distinct rearrangements of a query vector by automorphisms."""
    return sorted({tuple(vec[i] for i in p) for p in sk.perms(d.use_e, d.use_v)})


def query_fragments(q: Query, features: dict[str, S.Skeleton], d: Distance, min_edges: int = 1, max_edges: int = 4) -> list[Fragment]:
    """The connected edge sets of a query whose shape is a feature; vectors in least form."""
    out = []
    for s in connected_edge_sets(q.ends, max_edges):
        if len(s) < min_edges:
            continue
        sk, vertices, order = S.placed([q.ends[k] for k in s])
        if sk.class_key in features:
            vec = least_of(fragment_vector(q, sk, vertices, [s[k] for k in order], d), sk, d)
            out.append(Fragment(q.qid, len(out), sk.class_key, tuple(sorted(vertices, key=str)), s, vec))
    return out


def fragments_frame(spark: SparkSession, fragments: list[Fragment]) -> DataFrame:
    rows = [(f.qid, f.fid, f.class_key, [str(v) for v in f.vset], list(f.eset), [str(x) for x in f.vec]) for f in fragments]
    return spark.createDataFrame(rows, "qid long, fid int, class_key string, vset array<string>, eset array<int>, qvec array<string>")
