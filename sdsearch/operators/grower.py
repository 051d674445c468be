"""Occurrences of shapes within packed graphs, a batch of graphs at a time.

A graph arrives whole, so nothing is shuffled however many edges a shape has. Within a batch the embeddings of a shape
are grown an edge at a time for all graphs at once, as columns of numbers; symmetry conditions leave one embedding of
each image. Growth goes depth first over runs of at most ROWS expected rows, so memory is bounded whatever the graphs'
degrees, and what is kept of an image is its label vector and how often it occurs in the graph."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from ..functions import skeleton as S
from ..functions.distance import Distance

#: Rows of embeddings that are grown at once, and edges of the graphs of a batch.
ROWS, EDGES = 1 << 20, 1 << 16
#: Labels of a batch up to which a shape's last edge is counted by label instead of grown.
FEW_LABELS = 64
#: Labels up to which shapes of two and three edges are counted from the labels at each vertex, none of them grown.
COUNTED_LABELS = 8


@dataclass
class Batch:
    """Some graphs' links in both directions, sorted by their first end; vertices are numbered through the batch."""

    gid: np.ndarray
    vid: np.ndarray
    of: np.ndarray
    u: np.ndarray
    v: np.ndarray
    edge: np.ndarray
    first: np.ndarray
    elabel: np.ndarray
    eweight: np.ndarray
    vlabel: np.ndarray
    vweight: np.ndarray

    @classmethod
    def read(cls, b: pa.RecordBatch) -> Batch:
        gid = b.column("gid").to_numpy(zero_copy_only=False)
        vs, es = b.column("vs"), b.column("es")
        n_v, n_e = np.diff(vs.offsets.to_numpy()), np.diff(es.offsets.to_numpy())
        v, e = vs.flatten(), es.flatten()
        vid, of = v.field("vid").to_numpy(zero_copy_only=False), np.repeat(np.arange(len(gid)), n_v)
        owner = np.repeat(np.arange(len(gid)), n_e)
        names = np.unique(vid)  # a graph and a vertex's number among all are one number, and an id's place is found by search
        keys = of * len(names) + np.searchsorted(names, vid)
        order = None if (keys[1:] > keys[:-1]).all() else np.argsort(keys, kind="stable")
        keys, ends = keys if order is None else keys[order], []
        for name in ("src", "dst"):
            x = e.field(name).to_numpy(zero_copy_only=False).astype(vid.dtype)
            at = np.searchsorted(keys, owner * len(names) + np.searchsorted(names, x))
            ends.append(at if order is None else order[at])
        a, z = ends
        u, w, k = np.concatenate((a, z)), np.concatenate((z, a)), np.tile(np.arange(len(a)), 2)
        order = np.lexsort((w, u))
        u, w, k = u[order], w[order], k[order]
        labels = lambda c: c.to_numpy(zero_copy_only=False).astype(object)
        numbers = lambda c: c.to_numpy(zero_copy_only=False).astype(float)
        return cls(gid, vid, of, u, w, k, np.searchsorted(u, np.arange(len(vid) + 1)), labels(e.field("elabel")), numbers(e.field("eweight")), labels(v.field("vlabel")), numbers(v.field("vweight")))


def embeddings(g: Batch, sk: S.Skeleton, once: bool = True, short: int = 0) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(vertices, edges): rows of embeddings, a column a vertex and an edge of the shape; once: one of each image.

    short: so many edges of the shape, the last of its order, are left out; their columns hold -1."""
    order, asked = sk.join_order(), sk.orderings() if once else []
    order = order[: len(order) - short]
    degree, links = np.diff(g.first), g.u.astype(np.int64) * len(g.first) + g.v

    def kept(vs: np.ndarray, es: np.ndarray, known: set[int], new: list[int]) -> tuple[np.ndarray, np.ndarray]:
        keep = np.ones(len(vs), bool)
        for x, y in asked:
            if x in known and y in known and (x in new or y in new):
                keep &= g.vid[vs[:, x]] < g.vid[vs[:, y]]
        return (vs, es) if keep.all() else (vs[keep], es[keep])

    def grow(at: int, vs: np.ndarray, es: np.ndarray, known: set[int]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        if not len(vs):
            return
        if at == len(order):
            yield vs, es
            return
        k, fresh = order[at]
        a, b = sk.edges[k]
        if a not in known:
            a, b = b, a
        if not fresh:
            # the links of a vertex are sorted by their other end
            where = np.searchsorted(links, vs[:, a].astype(np.int64) * len(g.first) + vs[:, b])
            hit = where < len(g.u)
            hit[hit] = (g.u[where[hit]] == vs[hit, a]) & (g.v[where[hit]] == vs[hit, b])
            es = es[hit].copy()
            es[:, k] = g.edge[where[hit]]
            yield from grow(at + 1, vs[hit], es, known)
            return
        size = degree[vs[:, a]]
        ends = np.cumsum(size)
        begin = 0
        while begin < len(vs):
            base = ends[begin - 1] if begin else 0
            stop = max(begin + 1, int(np.searchsorted(ends, base + ROWS, "right")))
            own = size[begin:stop]
            rows = np.repeat(np.arange(begin, stop), own)
            link = np.arange(own.sum()) - np.repeat(np.cumsum(own) - own, own) + g.first[vs[rows, a]]
            to = g.v[link]
            free = np.ones(len(rows), bool)
            for c in known:
                if c != a:
                    free &= vs[rows, c] != to
            rows, link = rows[free], link[free]
            more_v, more_e = vs[rows], es[rows]
            more_v[:, b], more_e[:, k] = g.v[link], g.edge[link]
            yield from grow(at + 1, *kept(more_v, more_e, known | {b}, [b]), known | {b})
            begin = stop

    k, _ = order[0]
    a, b = sk.edges[k]
    vs, es = np.full((len(g.u), sk.n_v), -1, np.int32), np.full((len(g.u), sk.n_e), -1, np.int32)
    vs[:, a], vs[:, b], es[:, k] = g.u, g.v, g.edge
    yield from grow(1, *kept(vs, es, {a, b}, [a, b]), {a, b})


def _codes(values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(distinct values in order, the number of each value); a missing label sorts first, as in Spark."""
    if values.dtype == object:
        missing = np.array([x is None for x in values], bool)
        names, at = np.unique(np.where(missing, "", values).astype(str), return_inverse=True)
        return np.concatenate(([None], names.astype(object))), np.where(missing, 0, at + 1)
    return np.unique(values, return_inverse=True)


def _least(rows: np.ndarray, perms: list[tuple[int, ...]]) -> np.ndarray:
    """Each row in the least of its rearrangements."""
    best = rows[:, list(perms[0])]
    for p in perms[1:]:
        other = rows[:, list(p)]
        less, same = np.zeros(len(rows), bool), np.ones(len(rows), bool)
        for c in range(rows.shape[1]):
            less |= same & (other[:, c] < best[:, c])
            same &= other[:, c] == best[:, c]
        best = np.where(less[:, None], other, best)
    return best


def _distinct(rows: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct rows and the sums of their counts."""
    if not len(rows):
        return rows, counts
    order = np.lexsort(rows.T[::-1])
    rows = rows[order]
    first = np.append(True, (rows[1:] != rows[:-1]).any(axis=1))
    return rows[first], np.add.reduceat(counts[order], np.flatnonzero(first))


def _by_last_label(g: Batch, sk: S.Skeleton, at_e: np.ndarray, n_labels: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(graph, codes of the edges, embeddings) for a shape whose last edge brings a vertex, with no row an image: at the
    known end, links of each label are counted once a vertex, less those to vertices that are already taken."""
    k = sk.join_order()[-1][0]
    known = set().union(*(sk.edges[j] for j, _ in sk.join_order()[:-1]))
    a = next(v for v in sk.edges[k] if v in known)
    n_v, top = len(g.first) - 1, n_labels**sk.n_e
    free_at = np.bincount(g.u.astype(np.int64) * n_labels + at_e[g.edge], minlength=n_v * n_labels).reshape(n_v, n_labels)
    links = g.u.astype(np.int64) * (n_v + 1) + g.v
    weight = [n_labels ** (sk.n_e - 1 - j) for j in range(sk.n_e)]
    span, keys, counts = len(g.gid) * top, np.zeros(0, np.int64), np.zeros(0, np.int64)
    dense = np.zeros(span, np.int64) if span <= 1 << 22 else None
    for vs, es in embeddings(g, sk, once=False, short=1):
        for start in range(0, len(vs), ROWS // 4):
            v, e = vs[start : start + ROWS // 4], es[start : start + ROWS // 4]
            free = free_at[v[:, a]]
            for c in known - {a}:
                wanted = v[:, a].astype(np.int64) * (n_v + 1) + v[:, c]
                where = np.minimum(np.searchsorted(links, wanted), len(links) - 1)
                taken = np.flatnonzero(links[where] == wanted)
                free[taken, at_e[g.edge[where[taken]]]] -= 1
            base = g.of[v[:, a]].astype(np.int64) * top
            for j in range(sk.n_e):
                if j != k:
                    base += at_e[e[:, j]] * weight[j]
            row, label = np.nonzero(free)
            key, n = base[row] + label * weight[k], free[row, label]
            if dense is not None:
                dense += np.bincount(key, n, span).astype(np.int64)
                continue
            key, at = np.unique(np.concatenate((keys, key)), return_inverse=True)
            keys, counts = key, np.bincount(at, np.concatenate((counts, n))).astype(np.int64)
    if dense is not None:
        keys = np.flatnonzero(dense)
        counts = dense[keys]
    return keys // top, np.stack([keys // w % n_labels for w in weight], axis=1), counts


def triangles(g: Batch) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(the third vertex's graph, edges): rows of triangles, each once, from pairs of links to vertices of higher degree."""
    degree, n = np.diff(g.first), len(g.first)
    rank = np.empty(n - 1, np.int64)
    rank[np.argsort(degree, kind="stable")] = np.arange(n - 1)
    up = np.flatnonzero(rank[g.u] < rank[g.v])
    links, ends = g.u.astype(np.int64) * n + g.v, np.searchsorted(g.u[up], g.u[up], "right")
    more = ends - np.arange(len(up)) - 1  # the links after each one from the same vertex
    total, begin = np.cumsum(more), 0
    while begin < len(up):
        stop = max(begin + 1, int(np.searchsorted(total, (total[begin - 1] if begin else 0) + ROWS, "right")))
        size = more[begin:stop]
        one = np.repeat(np.arange(begin, stop), size)
        other = np.arange(len(one)) - np.repeat(np.cumsum(size) - size, size) + one + 1
        begin, one, other = stop, up[one], up[other]
        wanted = g.v[one].astype(np.int64) * n + g.v[other]
        where = np.minimum(np.searchsorted(links, wanted), len(links) - 1)
        hit = links[where] == wanted
        yield g.of[g.u[one[hit]]], np.stack((g.edge[one[hit]], g.edge[other[hit]], g.edge[where[hit]]), axis=1)


def _counted(g: Batch, sk: S.Skeleton, at_e: np.ndarray, n_labels: int) -> tuple[np.ndarray, np.ndarray, np.ndarray] | None:
    """What _by_last_label gives, for stars of two or three edges and paths of three, with no embedding grown: from the labels at
    each vertex, and for paths less those that close to a triangle. None for other shapes."""
    degree = np.bincount(np.array(sk.edges).ravel())
    star, path = sk.n_e in (2, 3) and degree.max() == sk.n_e, sk.n_e == 3 and sorted(degree) == [1, 1, 2, 2]
    if not (star or path):
        return None
    n_v, graphs, top = len(g.first) - 1, len(g.gid), n_labels**sk.n_e
    label = at_e[g.edge]
    at = np.bincount(g.u.astype(np.int64) * n_labels + label, minlength=n_v * n_labels).reshape(n_v, n_labels)
    dense = np.zeros((graphs, top), np.int64)
    starts = np.searchsorted(g.of, np.arange(graphs))
    bare = np.bincount(g.of, minlength=graphs) == 0

    def summed(n: np.ndarray) -> np.ndarray:
        out = np.add.reduceat(np.append(n, 0), starts)
        out[bare] = 0
        return out

    weight = [n_labels ** (sk.n_e - 1 - j) for j in range(sk.n_e)]
    if star:
        for code in range(top):
            own = [code // w % n_labels for w in weight]
            n = np.ones(n_v, np.int64)
            for j, x in enumerate(own):
                n = n * (at[:, x] - own[:j].count(x))
            dense[:, code] = summed(n)
    else:
        mid = next(j for j, (a, b) in enumerate(sk.edges) if degree[a] == degree[b] == 2)
        ends = [weight[j] for j in range(3) if j != mid]
        for m in range(n_labels):
            pick = label == m
            u, v, less = g.u[pick], g.v[pick], (np.arange(n_labels) == m).astype(np.int64)
            far = at[v] - less
            first = np.searchsorted(u, np.arange(n_v + 1))
            for b in range(n_labels):  # links of a vertex are summed first, then the vertices of a graph
                sums = np.concatenate(([0], np.cumsum(far[:, b])))
                beyond = sums[first[1:]] - sums[first[:-1]]
                for a in range(n_labels):
                    dense[:, m * weight[mid] + a * ends[0] + b * ends[1]] = summed((at[:, a] - less[a]) * beyond)
        for of, es in triangles(g):
            x = at_e[es]
            for j, a, b in ((0, 1, 2), (1, 2, 0), (2, 0, 1)):
                for one, two in ((a, b), (b, a)):
                    key = of.astype(np.int64) * top + x[:, j] * weight[mid] + x[:, one] * ends[0] + x[:, two] * ends[1]
                    dense -= np.bincount(key, minlength=graphs * top).reshape(graphs, top)
    keys = np.flatnonzero(dense)
    return keys // top, np.stack([keys // w % n_labels for w in weight], axis=1), dense.ravel()[keys]


def vectors(g: Batch, sk: S.Skeleton, d: Distance) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(number of the graph, codes of the least vector, occurrences) of a shape's images in each graph."""
    names, _, at_e, at_v = _coded(g, d)
    perms = sk.perms(d.use_e, d.use_v)
    if d.use_e and not (d.use_v or d.numeric) and len(names) <= COUNTED_LABELS:
        if sk.n_e == sk.n_v == 3:
            held, counts = np.zeros((0, 4), np.int64), np.zeros(0, np.int64)
            for of, es in triangles(g):
                rows, n = _distinct(np.concatenate((of[:, None], _least(at_e[es], perms)), axis=1), np.ones(len(of), np.int64))
                held, counts = _distinct(np.concatenate((held, rows)), np.concatenate((counts, n)))
            return held[:, 0], held[:, 1:], counts
        if (found := _counted(g, sk, at_e, len(names))) is not None:
            of, codes, n = found
            rows, n = _distinct(np.concatenate((of[:, None], _least(codes, perms)), axis=1), n)
            return rows[:, 0], rows[:, 1:], n // len(sk.vperms)
    if sk.n_e > 1 and sk.join_order()[-1][1] and d.use_e and not (d.use_v or d.numeric) and len(names) <= FEW_LABELS and len(g.gid) * len(names) ** sk.n_e < 1 << 62:
        of, codes, n = _by_last_label(g, sk, at_e, len(names))
        rows, n = _distinct(np.concatenate((of[:, None], _least(codes, perms)), axis=1), n)
        return rows[:, 0], rows[:, 1:], n // len(sk.vperms)
    held, counts = np.zeros((0, 1 + len(perms[0])), np.int64), np.zeros(0, np.int64)
    for vs, es in embeddings(g, sk):
        raw = np.concatenate([x for x in ((at_e[es] if d.use_e else None), (at_v[vs] if d.use_v else None)) if x is not None], axis=1)
        own = np.concatenate((g.of[vs[:, :1]], _least(raw, perms)), axis=1)
        rows, n = _distinct(own, np.ones(len(own), np.int64))
        held, counts = _distinct(np.concatenate((held, rows)), np.concatenate((counts, n)))
    return held[:, 0], held[:, 1:], counts


def _coded(g: Batch, d: Distance) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(values in order, of edges and vertices; numbers of the edges' and the vertices' values): one order for both; of edges
    alone where vertices do not count. Worked out once a batch."""
    held = g.__dict__.setdefault("coded", {})
    if (d.numeric, d.use_v) not in held:
        e, v = (g.eweight, g.vweight) if d.numeric else (g.elabel, g.vlabel)
        names, at = _codes(np.concatenate((e, v)) if d.use_v else e)
        held[d.numeric, d.use_v] = names, names, at[: len(e)], at[len(e) :]
    return held[d.numeric, d.use_v]


def batches_of(batches: Iterator[pa.RecordBatch], edges: int = EDGES) -> Iterator[pa.RecordBatch]:
    """The same graphs in batches of about so many edges."""
    for b in batches:
        sizes = np.diff(b.column("es").offsets.to_numpy())
        start = held = 0
        for row, n in enumerate(sizes.tolist()):
            if held and held + n > edges:
                yield b.slice(start, row - start)
                start, held = row, 0
            held += n
        if start < b.num_rows:
            yield b.slice(start)


def images(packed: DataFrame, skeletons, d: Distance, made: Callable = iter) -> DataFrame:
    """class_key, gid, vec, n_occ: the least vectors of the images of several shapes in each graph, without a shuffle.

    packed: gid, vs, es as graphdb.pack gives them, or rows that `made` makes such batches of (graphdb.packing)."""
    wanted = list(skeletons)
    kind = pa.float64() if d.numeric else pa.string()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches_of(made(batches)):
            g = Batch.read(b)
            if not len(g.u):
                continue
            names = _coded(g, d)[0]
            for sk in wanted:
                of, codes, n = vectors(g, sk, d)
                for at in range(0, len(of), 1 << 18):
                    part = slice(at, at + (1 << 18))
                    rows, width = codes[part], codes.shape[1]
                    vec = pa.ListArray.from_arrays(pa.array(np.arange(len(rows) + 1, dtype=np.int32) * width), pa.array(names[rows.ravel()], kind))
                    yield pa.RecordBatch.from_arrays([pa.array([sk.class_key] * len(rows), pa.string()), pa.array(g.gid[of[part]], pa.int64()), vec, pa.array(n[part], pa.int64())], ["class_key", "gid", "vec", "n_occ"])

    return (packed.select("gid", "vs", "es") if made is iter else packed).mapInArrow(run, f"class_key string, gid long, vec array<{'double' if d.numeric else 'string'}>, n_occ long")


def occurrences(packed: DataFrame, sk: S.Skeleton, once: bool = False) -> DataFrame:
    """gid, v0.., l0.. and w0..: the embeddings of one shape with the labels and weights of their edges; once: images."""
    names = ["gid", *(f"v{i}" for i in range(sk.n_v)), *(f"l{i}" for i in range(sk.n_e)), *(f"w{i}" for i in range(sk.n_e))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches_of(batches):
            g = Batch.read(b)
            for vs, es in embeddings(g, sk, once) if len(g.u) else ():
                for at in range(0, len(vs), 1 << 17):
                    v, e = vs[at : at + (1 << 17)], es[at : at + (1 << 17)]
                    columns = [pa.array(g.gid[g.of[v[:, 0]]], pa.int64()), *(pa.array(g.vid[x], pa.int64()) for x in v.T), *(pa.array(g.elabel[x], pa.string()) for x in e.T), *(pa.array(g.eweight[x], pa.float64()) for x in e.T)]
                    yield pa.RecordBatch.from_arrays(columns, names)

    kinds = ["long"] * (1 + sk.n_v) + ["string"] * sk.n_e + ["double"] * sk.n_e
    return packed.select("gid", "vs", "es").mapInArrow(run, ", ".join(f"{n} {k}" for n, k in zip(names, kinds, strict=True)))


def counts(packed: DataFrame, skeletons, made: Callable = iter) -> DataFrame:
    """class_key, gid, n: how many images of each shape a graph holds, for the graphs that hold any. made: as of images."""
    wanted = list(skeletons)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches_of(made(batches)):
            g = Batch.read(b)
            for sk in wanted if len(g.u) else ():
                n = np.zeros(len(g.gid), np.int64)
                for vs, _ in embeddings(g, sk):
                    n += np.bincount(g.of[vs[:, 0]], minlength=len(n))
                hit = np.flatnonzero(n)
                yield pa.RecordBatch.from_arrays([pa.array([sk.class_key] * len(hit), pa.string()), pa.array(g.gid[hit], pa.int64()), pa.array(n[hit])], ["class_key", "gid", "n"])

    return (packed.select("gid", "vs", "es") if made is iter else packed).mapInArrow(run, "class_key string, gid long, n long")
