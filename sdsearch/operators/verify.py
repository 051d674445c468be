"""Exact distances of candidates: bounded search within each graph, or joins that prune after every edge."""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import skeleton as S
from ..functions.distance import Distance, Mixed
from ..sources.graphdb import GraphDb, pack
from .enumerate import Query
from .grower import Batch, batches_of
from .together import LEVELS, Graphs, distances, settled, walk_from

INF = float("inf")
#: Edges from which on a query is matched with bounds for the rest of its walk.
GUIDED = 4
#: Edges of graphs that are searched together.
SEARCHED = 1 << 18
#: Queries that are bits of one number, and numbers of graphs that are sent to all tasks at most.
BITS, SENT = 62, 1_000_000


def match_order(q: Query, common: dict | None = None) -> list[int]:
    """Edges in an order that stays connected where it can, edges with rare labels and closing edges first."""
    common = common or {}
    left, seen, out = set(range(len(q.edges))), set(), []
    key = lambda k: (common.get(q.edges[k][2], 0), k)
    while left:
        closing = [k for k in left if q.edges[k][0] in seen and q.edges[k][1] in seen]
        beside = [k for k in left if q.edges[k][0] in seen or q.edges[k][1] in seen]
        k = min(closing or beside or left, key=key)
        out.append(k)
        seen |= set(q.edges[k][:2])
        left.remove(k)
    return out


@dataclass
class Graph:
    """One graph's links and values, as the search reads them."""

    near: dict
    vertices: dict

    @classmethod
    def of(cls, vs, es) -> Graph:
        near: dict = {int(v["vid"]): {} for v in vs}
        for e in es:
            a, b, x = int(e["src"]), int(e["dst"]), (e["elabel"], e["eweight"])
            near.setdefault(a, {})[b] = x
            near.setdefault(b, {})[a] = x
        return cls(near, {int(v["vid"]): (v["vlabel"], v["vweight"]) for v in vs})


def domains(q: Query, g: Graph, degree: dict, d: Distance | Mixed, sigma: float) -> dict:
    """For each query vertex, the vertices that it can be laid on within sigma: of enough links, of labels near enough
    (each label that lacks a partner costs one, where costs are units), and beside possible places of its neighbours."""
    unit = isinstance(d, Distance) and not d.numeric and d.use_e and d.score_e is None
    beside: dict = {}
    need: dict = {}
    for a, b, label, _ in q.edges:
        for v, w in ((a, b), (b, a)):
            beside.setdefault(v, set()).add(w)
            need.setdefault(v, Counter())[label] += 1
    have = {x: Counter(value[0] for value in near.values()) for x, near in g.near.items()} if unit and sigma != INF else None

    def lacks(v, x) -> float:
        return sum(max(0, n - have[x][label]) for label, n in need[v].items()) * d.scale if have else 0.0

    out = {v: {x for x, near in g.near.items() if len(near) >= degree[v] and lacks(v, x) <= sigma} for v in degree}
    changed = True
    while changed:
        changed = False
        for v, places in out.items():
            kept = {x for x in places if all(not out[w].isdisjoint(g.near[x]) for w in beside[v])}
            if len(kept) < len(places):
                out[v], changed = kept, True
    return out


def best_image(q: Query, g: Graph, d: Distance | Mixed, sigma: float = INF, max_steps: int | None = None, order: list[int] | None = None, first: bool = False) -> tuple[float, dict | None, bool]:
    """(least distance, the image that has it, whether the search was complete): inf and None if none is within sigma.

    first: any image will do. Cheaper continuations are tried first, and a branch ends when it can't improve."""
    parts = [(d.md, 1.0), (d.ld, d.alpha)] if isinstance(d, Mixed) else [(d, 1.0)]

    def cost(x, y, vertex: bool) -> float:
        return sum(a * p.value(x[p.numeric], y[p.numeric], vertex) for p, a in parts if (p.use_v if vertex else p.use_e))

    order = match_order(q) if order is None else order
    at_vertex = {v: q.vertex(v) for e in q.edges for v in e[:2]}
    use_v = any(p.use_v for p, _ in parts)
    degree: dict = {}
    for e in q.edges:
        for v in e[:2]:
            degree[v] = degree.get(v, 0) + 1
    best, image, steps, complete = INF, None, 0, True
    domain = domains(q, g, degree, d, sigma) if len(q.edges) > 4 else {v: g.near for v in degree}
    if not all(domain.values()):
        return best, image, complete

    def place(v, x) -> float:
        return cost(at_vertex[v], g.vertices[x], True) if use_v else 0.0

    def go(k: int, so_far: float, to: dict, used: set) -> None:
        nonlocal best, image, steps, complete
        if so_far > sigma or so_far >= best or (first and image is not None):
            return
        steps += 1
        if max_steps is not None and steps > max_steps:
            complete = False
            return
        if k == len(order):
            best, image = so_far, dict(to)
            return
        a, b, label, w = q.edges[order[k]]
        if a in to and b in to:
            x = g.near[to[a]].get(to[b])
            if x is not None:
                go(k + 1, so_far + cost((label, w), x, False), to, used)
            return
        if a not in to and b not in to:
            starts = [x for x in domain[a] if x not in used and len(g.near[x]) >= degree[a]]
        else:
            starts = [to[a] if a in to else to[b]]
            if b in to:
                a, b = b, a
        ways = []
        for s in starts:
            base = 0.0 if a in to else place(a, s)
            for x, value in g.near[s].items():
                if x not in used and x != s and x in domain[b] and len(g.near[x]) >= degree[b]:
                    ways.append((base + cost((label, w), value, False) + place(b, x), s, x))
        ways.sort()
        for extra, s, x in ways:
            added = {b: x} if a in to else {a: s, b: x}
            go(k + 1, so_far + extra, to | added, used | set(added.values()))

    go(0, 0.0, {}, set())
    return best, image, complete


@dataclass
class Links:
    """A graph's links in both directions as columns, sorted by their first end, for bounds over all vertices at once."""

    ids: list
    at: dict
    first: np.ndarray
    to: np.ndarray
    label: np.ndarray
    labels: list

    @classmethod
    def of(cls, g: Graph) -> Links:
        ids = sorted(g.near)
        at = {x: k for k, x in enumerate(ids)}
        labels = sorted({value[0] for near in g.near.values() for value in near.values()}, key=str)
        code = {x: k for k, x in enumerate(labels)}
        flat = [(at[y], code[value[0]]) for x in ids for y, value in g.near[x].items()]
        to, label = np.array(flat, np.int64).reshape(-1, 2).T
        return cls(ids, at, np.cumsum([0] + [len(g.near[x]) for x in ids]), to, label, labels)


def counted(q: Query, d: Distance | Mixed) -> bool:
    """Whether costs are whole numbers for labels that differ, and the query is one that `guided` can walk."""
    return isinstance(d, Distance) and not d.numeric and d.score_e is None and d.score_v is None and float(d.scale).is_integer() and len(q.edges) <= 400 and S.connected(q.ends)


def guided(q: Query, g: Graph, links: Links, d: Distance, sigma: float = INF, max_steps: int | None = None) -> tuple[float, dict | None, bool]:
    """What best_image gives, for large queries: the query is walked depth first, and each place is weighed with the least
    that the rest of the walk can cost from there when images may overlap, worked out for all places beforehand."""
    scale = float(d.scale)
    need, has = Counter(e[2] for e in q.edges), Counter(value[0] for near in g.near.values() for value in near.values())
    beside: dict = {}
    for a, b, label, _ in q.edges:
        beside.setdefault(a, {})[b] = label
        beside.setdefault(b, {})[a] = label
    if len(beside) > len(g.near) or 2 * len(q.edges) > len(links.to):
        return INF, None, True
    if d.use_e and sum(max(0, n - has[x] // 2) for x, n in need.items()) * scale > sigma:
        return INF, None, True
    n, degree = len(links.ids), np.diff(links.first)
    place = {v: np.where(degree >= len(near), 0.0, INF) for v, near in beside.items()}
    if d.use_e and sigma != INF:  # links that a vertex lacks, label by label
        own = np.bincount(np.repeat(np.arange(n), degree) * max(1, len(links.labels)) + links.label, minlength=n * max(1, len(links.labels))).reshape(n, -1)
        for v, near in beside.items():
            lacking = sum(np.maximum(0, c - (own[:, links.labels.index(x)] if x in links.labels else 0)) for x, c in Counter(near.values()).items())
            place[v] = np.where(lacking * scale <= sigma, place[v], INF)
    if d.use_v:
        named, wanted = np.array([g.vertices[x][0] for x in links.ids], object), {x[0]: x[1] for x in q.vertices}
        for v in beside:
            place[v] = place[v] + scale * (named != wanted.get(v, "?"))
    root = min(beside, key=lambda v: (int(np.isfinite(place[v]).sum()), -len(beside[v]), str(v)))
    walk, parent, back = walk_from(beside, root)
    step = {x: np.array([0.0 if y == x or not d.use_e else scale for y in links.labels])[links.label] for x in need}
    empty, starts = degree == 0, links.first[:-1]  # a last value stands behind all links, for vertices without any
    rest, least = {v: place[v].copy() for v in walk}, {}
    for v in reversed(walk[1:]):  # rest[v]: from v's place on; least[v]: over the places beside its parent's
        cheapest = np.minimum.reduceat(np.append(step[beside[v][parent[v]]] + rest[v][links.to], INF), starts)
        cheapest[empty] = INF
        least[v] = cheapest
        rest[parent[v]] += cheapest
    best, image, steps, complete = INF, None, 0, True
    order = np.lexsort((np.arange(n), degree, rest[root]))
    rest_of, least_of = {v: rest[v].tolist() for v in walk}, {v: least[v].tolist() for v in walk[1:]}
    near = [{links.at[y]: value[0] for y, value in g.near[x].items()} for x in links.ids]
    thick, to, used = degree.tolist(), {}, set()

    def differs(label, other) -> float:
        return scale if d.use_e and label != other else 0.0

    def go(k: int, bound: float) -> None:
        nonlocal best, image, steps, complete
        steps += 1
        if max_steps is not None and steps > max_steps:
            complete = False
            return
        if k == len(walk):
            best, image = bound, {v: links.ids[x] for v, x in to.items()}
            return
        v = walk[k]
        x, label, ways = to[parent[v]], beside[v][parent[v]], []
        base, further = bound - least_of[v][x], rest_of[v]
        for y, other in near[x].items():
            if y in used:
                continue
            total = base + differs(label, other) + further[y]
            if total > sigma or total >= best:
                continue
            for w in back[v]:
                closing = near[y].get(to[w], near)
                if closing is near:
                    break
                total += differs(beside[v][w], closing)
            else:
                if total <= sigma and total < best:
                    ways.append((total, thick[y], y))
        for total, _, y in sorted(ways):
            if total >= best or not complete:
                return
            to[v] = y
            used.add(y)
            go(k + 1, total)
            used.discard(y)
            del to[v]

    for x in order.tolist():
        bound = rest_of[root][x]
        if bound > sigma or bound >= best or bound == INF or not complete:
            break
        to[root] = x
        used.add(x)
        go(1, bound)
        used.clear()
        to.clear()
    return best, image, complete


def asked_graphs(wanted: DataFrame, db: GraphDb, qids: list[int]) -> DataFrame:
    """gid, vs, es, qids of the graphs that queries ask for.

    Graphs that are stored packed stay where they are read: what moves are numbers a graph, with a bit a query, if these are
    few enough to be sent to all tasks."""
    if db.graphs is not None and qids:
        from ..sources.store import stored

        words = [qids[k : k + BITS] for k in range(0, len(qids), BITS)]
        bit = [F.create_map(*[F.lit(x).cast("long") for k, qid in enumerate(own) for x in (qid, 1 << k)]) for own in words]
        asked = stored(wanted.groupBy("gid").agg(*[F.bit_or(F.coalesce(bit[n][F.col("qid")], F.lit(0).cast("long"))).alias(f"bits{n}") for n in range(len(words))]), "asked")
        if asked.count() * len(words) <= SENT:
            held = F.array_compact(F.array(*[F.when(F.col(f"bits{n}").bitwiseAND(F.lit(1 << k)) != 0, F.lit(qid).cast("long")) for n, own in enumerate(words) for k, qid in enumerate(own)]))
            return db.graphs.join(F.broadcast(asked), "gid").select("gid", "vs", "es", held.alias("qids"))
    return pack(db.keep(wanted.select("gid").distinct())).join(wanted.groupBy("gid").agg(F.collect_set("qid").alias("qids")), "gid")


_OUT = "qid long, gid long, distance double, mapping map<string, long>, complete boolean"


def search(pairs: DataFrame, db: GraphDb, queries: list[Query], d: Distance | Mixed, sigma: float = INF, strict: bool = False, max_steps: int | None = None, shape_only: bool = False, tasks: int | None = None) -> DataFrame:
    """qid, gid, distance, mapping, complete for the pairs (qid, gid) within sigma.

    Graphs of pairs are fetched by `asked_graphs` and matched a batch at a time by large queries under unit costs, else a row
    at a time; queries, which are small, go with the task.
    With max_steps a search that was cut off is reported as not complete, and never dropped;
    `finished` searches those again. tasks: among how many tasks the graphs are dealt (None: as Spark sees fit)."""
    by, walkable = {q.qid: q for q in queries}, {q.qid: counted(q, d) for q in queries}
    rows = asked_graphs(pairs.select("qid", "gid"), db, sorted(by))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches_of(batches, SEARCHED):
            out, gids, asked, alone = [], b.column("gid").to_pylist(), b.column("qids").to_pylist(), {}
            wide = [qid for qid in sorted({x for own in asked for x in own}) if len(by[qid].edges) > GUIDED and walkable[qid] and not shape_only]
            together = bool(wide) and d.scale > 0 and sigma <= LEVELS * d.scale
            graphs = Graphs.read(Batch.read(b)) if together and len(b.column("es").flatten()) else None
            for qid in wide if graphs else ():
                own = np.array([qid in x for x in asked])
                for k, best, image, complete in settled(by[qid], graphs, d, sigma, own) if max_steps is None else distances(by[qid], graphs, d, sigma, max_steps, own):
                    out.append((qid, gids[k], best, image, complete))
            for row, (gid, qids) in enumerate(zip(gids, asked, strict=True)):
                for qid in sorted(qids):
                    if together and qid in wide:
                        continue
                    if row not in alone:
                        alone = {row: Graph.of(b.column("vs")[row].as_py(), b.column("es")[row].as_py())}
                        links, common = Links.of(alone[row]), Counter(b.column("es")[row].values.field("elabel").to_pylist())
                    if qid in wide:
                        out.append((qid, gid, *guided(by[qid], alone[row], links, d, sigma, max_steps)))
                    else:
                        out.append((qid, gid, *best_image(by[qid], alone[row], d, sigma, max_steps, match_order(by[qid], common), shape_only)))
            out = [x for x in out if x[3] is not None and (x[2] < sigma if strict else x[2] <= sigma) or not x[4]]
            qids, gids, best, image, complete = zip(*out, strict=True) if out else ((),) * 5
            best = [None if x is None else y for x, y in zip(image, best, strict=True)]
            image = [None if x is None else [(str(k), v) for k, v in x.items()] for x in image]
            kinds = (pa.int64(), pa.int64(), pa.float64(), pa.map_(pa.string(), pa.int64()), pa.bool_())
            yield pa.RecordBatch.from_arrays([pa.array(list(x), k) for x, k in zip((qids, gids, best, image, complete), kinds, strict=True)], ["qid", "gid", "distance", "mapping", "complete"])

    rows = rows.select("gid", "vs", "es", "qids")
    return (rows.repartition(tasks) if tasks else rows).mapInArrow(run, _OUT)


def finished(found: DataFrame, db: GraphDb, queries: list[Query], d: Distance | Mixed, sigma: float = INF, strict: bool = False) -> DataFrame:
    """The rows of a search with a step budget, those that were cut off searched again without one: exact answers."""
    from ..sources.store import stored

    found = stored(found, "first_pass")
    tasks = 8 * found.sparkSession.sparkContext.defaultParallelism
    return found.where("complete").unionByName(search(found.where("not complete"), db, queries, d, sigma, strict, tasks=tasks))


def joins(db: GraphDb, q: Query, d: Distance, sigma: float = INF, pairs: DataFrame | None = None) -> DataFrame:
    """gid, distance by one join an edge of the query, dropping partial images beyond sigma after each.

    For connected queries; every embedding within sigma is a row, so it suits small shapes."""
    from ..sources.graphdb import symmetric

    if not S.connected(q.ends):
        raise ValueError("joins need a connected query")
    own = db if pairs is None else db.keep(pairs.select("gid"))
    sym = symmetric(own.edges.repartition("gid"))
    out, known = None, {}
    for n, k in enumerate(match_order(q)):
        a, b, label, w = q.edges[k]
        step = sym.select(F.col("gid").alias("g"), F.col("u").alias("x"), F.col("v").alias("y"), F.col(d.e_col).alias("value"))
        want = F.lit(w if d.numeric else label)
        if out is None:
            out = step.select(F.col("g").alias("gid"), F.col("x").alias("q0"), F.col("y").alias("q1"), "value").withColumn("cost", F.lit(0.0))
            known = {a: "q0", b: "q1"}
        else:
            if a not in known:
                a, b = b, a
            on = (F.col("gid") == F.col("g")) & (F.col(known[a]) == F.col("x"))
            if b in known:
                out = out.join(step, on & (F.col(known[b]) == F.col("y"))).drop("g", "x", "y")
            else:
                for c in known.values():
                    on &= F.col(c) != F.col("y")
                name = f"q{len(known)}"
                out = out.join(step, on).withColumnRenamed("y", name).drop("g", "x")
                known[b] = name
        if d.use_e:
            out = out.withColumn("cost", F.col("cost") + d.cost(F.col("value"), want))
        out = out.drop("value")
        if sigma != INF:
            out = out.where(F.col("cost") <= sigma)
    if d.use_v:
        for v, name in known.items():
            vertex = own.vertices.select(F.col("gid").alias("g"), F.col("vid").alias("x"), F.col(d.v_col).alias("value"))
            out = out.join(vertex, (F.col("gid") == F.col("g")) & (F.col(name) == F.col("x"))).withColumn("cost", F.col("cost") + d.cost(F.col("value"), F.lit(q.vertex(v)[1 if d.numeric else 0]), True)).drop("g", "x", "value")
    return out.groupBy("gid").agg(F.min("cost").alias("distance")).where(F.col("distance") <= sigma if sigma != INF else F.lit(True))


def minimum(q: Query, db: GraphDb, d: Distance | Mixed) -> DataFrame:
    """gid, distance of every graph that holds the shape."""
    pairs = db.gids().withColumn("qid", F.lit(q.qid).cast("long"))
    return search(pairs, db, [q], d).select("gid", "distance")
