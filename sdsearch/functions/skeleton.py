"""Shapes without labels: canonical codes, automorphisms, and the catalogue of all small connected shapes.

Shapes have a handful of vertices, so all of this is driver-side work, remembered per shape."""

from __future__ import annotations

import functools
from dataclasses import dataclass
from itertools import permutations

from pyspark.sql import DataFrame, SparkSession

Edges = tuple[tuple[int, int], ...]


def _renumbered(edges) -> tuple[int, Edges]:
    names = {v: k for k, v in enumerate(sorted({v for e in edges for v in e}))}
    return len(names), tuple(sorted({tuple(sorted((names[a], names[b]))) for a, b in edges}))


def connected(edges) -> bool:
    edges = list(edges)
    if not edges:
        return False
    seen, todo = {edges[0][0]}, [edges[0][0]]
    while todo:
        v = todo.pop()
        for a, b in edges:
            for x, y in ((a, b), (b, a)):
                if x == v and y not in seen:
                    seen.add(y)
                    todo.append(y)
    return all(a in seen for a, _ in edges)


def strip(edges: DataFrame) -> DataFrame:
    """The graphs without their labels."""
    return edges.select("gid", "src", "dst")


@functools.lru_cache(1 << 14)
def _matrix(n: int, edges: Edges) -> tuple[str, tuple[tuple[int, ...], ...]]:
    """The least upper-triangle string over the vertex orders that keep degrees falling, and the orders that reach it."""
    linked = {(a, b) for a, b in edges} | {(b, a) for a, b in edges}
    degree = [sum(v in e for e in edges) for v in range(n)]
    wanted = sorted(degree, reverse=True)
    best, reach = "", []

    def grow(order: list[int], text: str) -> None:
        nonlocal best, reach
        k = len(order)
        if best and text > best[: len(text)]:
            return
        if k == n:
            if not best or text < best:
                best, reach = text, []
            reach.append(tuple(order))
            return
        for v in range(n):
            if v not in order and degree[v] == wanted[k]:
                # an edge sorts before a gap, so that shapes begin with their links
                grow([*order, v], text + "".join("0" if (u, v) in linked else "1" for u in order))

    grow([], "")
    return f"{n}:{best}", tuple(reach)


def code_matrix(edges) -> str:
    """Canonical code by the least adjacency sequence: equal exactly for isomorphic shapes."""
    return _matrix(*_renumbered(edges))[0]


@functools.lru_cache(1 << 14)
def _walk_code(n: int, edges: Edges) -> str:
    """The least sequence of a depth-first walk: each step is (place from, place to), going back before going on."""
    near = [sorted({b if a == v else a for a, b in edges if v in (a, b)}) for v in range(n)]
    best: list[list] = [[]]

    def steps(place: dict[int, int], path: list[int], used: frozenset, out: list) -> None:
        if best[0] and out > best[0][: len(out)]:
            return
        if len(used) == len(edges):
            if not best[0] or out < best[0]:
                best[0] = out
            return
        tip = path[-1]
        back = sorted((place[w], w) for w in near[tip] if w in place and frozenset((tip, w)) not in used)
        if back:
            at, w = back[0]
            steps(place, path, used | {frozenset((tip, w))}, [*out, (place[tip], at)])
            return
        for depth in range(len(path) - 1, -1, -1):
            v = path[depth]
            fresh = [w for w in near[v] if w not in place]
            for w in fresh:
                steps(place | {w: len(place)}, [*path[: depth + 1], w], used | {frozenset((v, w))}, [*out, (place[v], len(place))])
            if fresh:
                return  # a depth-first walk leaves a vertex only when it is done

    for v in range(n):
        steps({v: 0}, [v], frozenset(), [])
    return ";".join(f"{a}-{b}" for a, b in best[0])


def code_dfs(edges) -> str:
    """Canonical code by the least depth-first walk: the same classes as code_matrix."""
    return _walk_code(*_renumbered(edges))


def same_class(a, b) -> bool:
    return code_matrix(a) == code_matrix(b)


@dataclass(frozen=True)
class Skeleton:
    """A shape in canonical vertex order; vperms and eperms belong together, one pair for each automorphism."""

    class_key: str
    n_v: int
    edges: Edges
    vperms: tuple[tuple[int, ...], ...]
    eperms: tuple[tuple[int, ...], ...]

    @property
    def n_e(self) -> int:
        return len(self.edges)

    @property
    def kind(self) -> str:
        degree = [sum(v in e for e in self.edges) for v in range(self.n_v)]
        if self.n_e == self.n_v - 1:
            return "path" if max(degree) <= 2 else "tree"
        return "ring" if self.n_e == self.n_v and max(degree) == 2 else "cyclic"

    def join_order(self) -> list[tuple[int, bool]]:
        """Edges in an order that stays connected and closes rings early: (number, whether it brings a new vertex)."""
        seen, left, out = set(self.edges[0]), set(range(1, self.n_e)), [(0, True)]
        while left:
            closing = [k for k in left if set(self.edges[k]) <= seen]
            k = min(closing or [k for k in left if set(self.edges[k]) & seen])
            out.append((k, not closing))
            seen |= set(self.edges[k])
            left.remove(k)
        return out

    def orderings(self) -> list[tuple[int, int]]:
        """Pairs (a, b) such that asking a's image to be less than b's leaves one embedding of each image."""
        group, out = list(self.vperms), []
        while len(group) > 1:
            orbits = [{p[v] for p in group} for v in range(self.n_v)]
            v = max(range(self.n_v), key=lambda v: len(orbits[v]))
            out += [(v, w) for w in sorted(orbits[v]) if w != v]
            group = [p for p in group if p[v] == v]
        return out

    def perms(self, use_e: bool = True, use_v: bool = False) -> list[tuple[int, ...]]:
        """Distinct permutations of a label vector: edges first, then vertices, as far as they are used."""
        both = zip(self.eperms, self.vperms, strict=True)
        shift = self.n_e if use_e else 0
        return sorted({(tuple(e) if use_e else ()) + (tuple(v + shift for v in vs) if use_v else ()) for e, vs in both})


@functools.lru_cache(1 << 14)
def _skeleton(n: int, edges: Edges) -> tuple[Skeleton, tuple[int, ...]]:
    code, reach = _matrix(n, edges)
    order = reach[0]
    place = {v: k for k, v in enumerate(order)}
    own = tuple(sorted(tuple(sorted((place[a], place[b]))) for a, b in edges))
    number = {e: k for k, e in enumerate(own)}
    vperms = tuple(sorted({tuple(place[o[k]] for k in range(n)) for o in reach}))
    eperms = tuple(tuple(number[tuple(sorted((p[a], p[b])))] for a, b in own) for p in vperms)
    return Skeleton(code, n, own, vperms, eperms), order


def skeleton_of(edges) -> Skeleton:
    return _skeleton(*_renumbered(edges))[0]


def placed(edges) -> tuple[Skeleton, list, list[int]]:
    """The skeleton of a shape, the shape's vertices in its order, and for each of its edges which one given it is."""
    edges = [tuple(e) for e in edges]
    names = sorted({v for e in edges for v in e})
    sk, order = _skeleton(*_renumbered(edges))
    vertices = [names[v] for v in order]
    at = {frozenset(e): k for k, e in enumerate(edges)}
    return sk, vertices, [at[frozenset((vertices[a], vertices[b]))] for a, b in sk.edges]


def automorphisms(sk: Skeleton) -> list[tuple[int, ...]]:
    return list(sk.vperms)


def automorphisms_naive(edges) -> set[tuple[int, ...]]:
    """By trying all vertex orders: a check for small shapes."""
    n, edges = _renumbered(edges)
    own = {frozenset(e) for e in edges}
    return {p for p in permutations(range(n)) if {frozenset((p[a], p[b])) for a, b in edges} == own}


@functools.cache
def catalogue(max_edges: int) -> tuple[Skeleton, ...]:
    """All connected shapes of 1 to max_edges edges, each grown from the smaller ones by one edge."""
    level, out = {(sk := skeleton_of([(0, 1)])).class_key: sk}, []
    for size in range(1, max_edges + 1):
        out += sorted(level.values(), key=lambda s: (s.n_v, s.class_key))
        grown: dict[str, Skeleton] = {}
        for s in level.values() if size < max_edges else ():
            for a in range(s.n_v):
                for b in range(a + 1, s.n_v + 1):
                    if (a, b) not in s.edges:
                        new = skeleton_of([*s.edges, (a, b)])
                        grown[new.class_key] = new
        level = grown
    return tuple(out)


def catalogue_frame(spark: SparkSession, skeletons) -> DataFrame:
    rows = [(s.class_key, s.n_v, s.n_e, s.kind, [{"a": a, "b": b} for a, b in s.edges], [list(p) for p in s.vperms], [list(p) for p in s.eperms]) for s in skeletons]
    return spark.createDataFrame(rows, "class_key string, n_v int, n_e int, kind string, edge_list array<struct<a: int, b: int>>, vperms array<array<int>>, eperms array<array<int>>")


def path(n_edges: int) -> Skeleton:
    return skeleton_of([(k, k + 1) for k in range(n_edges)])


def ring(n_edges: int) -> Skeleton:
    return skeleton_of([(k, (k + 1) % n_edges) for k in range(n_edges)])


def star(n_edges: int) -> Skeleton:
    return skeleton_of([(0, k + 1) for k in range(n_edges)])
