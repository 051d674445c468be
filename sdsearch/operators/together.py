"""Exact distances of a large query to a batch of graphs at once: what verify.guided gives, in columns of numbers.

The least that the rest of a walk can cost is worked out for all vertices of all graphs together. Then images are grown
for one distance after the other: first a few of each graph, which finds most answers, then all of those graphs that
were left undecided, depth first over runs of at most ROWS expected rows, so memory is bounded."""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass
from functools import cached_property, lru_cache

import numpy as np

from ..functions.distance import Distance
from .enumerate import Query
from .grower import Batch, _codes

INF = float("inf")
#: Rows that are grown at once, images of a graph that are grown first, and distances up to which graphs go together.
ROWS, FEW, LEVELS = 1 << 17, 8, 4
#: Places of a query's vertices in a batch's graphs that are weighed at once.
CELLS = 1 << 22
#: Images of a graph that a walk grows before another is tried, at first, and walks that are tried for each number.
STEPS, TURNS = 20_000, 8
#: How far around a query's vertex labels are compared before graphs are weighed.
RADIUS = 3


@dataclass
class Graphs:
    """Links of some graphs in both directions, sorted by their ends; labels are numbers, names list them in order."""

    at: np.ndarray
    vid: np.ndarray
    of: np.ndarray
    u: np.ndarray
    v: np.ndarray
    first: np.ndarray
    label: np.ndarray
    vlabel: np.ndarray
    names: dict
    vnames: dict

    @classmethod
    def read(cls, g: Batch) -> Graphs:
        (names, e), (vnames, v) = _codes(g.elabel), _codes(g.vlabel)
        number = lambda own: {x: k for k, x in enumerate(own.tolist())}
        return cls(np.arange(len(g.gid)), g.vid, g.of, g.u, g.v, g.first, e[g.edge], v, number(names), number(vnames))

    @cached_property
    def sizes(self) -> np.ndarray:
        return np.bincount(self.of, minlength=len(self.at))

    @cached_property
    def has(self) -> np.ndarray:
        """How many edges of each label a graph has."""
        n = max(1, len(self.names))
        return np.bincount(self.of[self.u] * n + self.label, minlength=len(self.at) * n).reshape(len(self.at), n) // 2

    @cached_property
    def links(self) -> tuple[np.ndarray, np.ndarray]:
        """(kind of a link and its first end as one number, in order; how many there are): a kind is the labels of the first end,
        of the edge and of the other end."""
        kind = (self.vlabel[self.u].astype(np.int64) * len(self.names) + self.label) * len(self.vnames) + self.vlabel[self.v]
        return np.unique(kind * len(self.vid) + self.u, return_counts=True)

    @cached_property
    def found(self) -> dict:
        return {}

    def alike(self, star: tuple) -> tuple[np.ndarray, np.ndarray]:
        """(vertices of a label that have links of the kinds a star counts, whether each graph has any): star is the label and
        (label of the edge, label of the other end, how many) of its links."""
        if star not in self.found:
            (keys, counts), n, own, parts = self.links, len(self.vid), None, []
            for label, other, wanted in star[1]:
                codes = self.vnames.get(star[0], -1), self.names.get(label, -1), self.vnames.get(other, -1)
                kind = (codes[0] * len(self.names) + codes[1]) * len(self.vnames) + codes[2]
                lo, hi = np.searchsorted(keys, (kind * n, (kind + 1) * n)) if min(codes) >= 0 else (0, 0)
                parts.append((hi - lo, lo, hi, kind, wanted))
            for size, lo, hi, kind, wanted in sorted(parts):
                one = keys[lo:hi] - kind * n
                one = one if wanted == 1 else one[counts[lo:hi] >= wanted]
                own = one if own is None else own[one[np.minimum(np.searchsorted(one, own), len(one) - 1)] == own] if len(one) else one
                if not len(own):
                    break
            held = np.zeros(len(self.at), bool)
            held[self.of[own]] = True
            self.found[star] = own, held
        return self.found[star]

    def only(self, kept: np.ndarray) -> Graphs:
        """Those graphs alone; at tells which they were."""
        own, links = kept[self.of], kept[self.of[self.u]]
        number, graph = np.cumsum(own) - 1, np.cumsum(kept) - 1
        u, v = number[self.u[links]], number[self.v[links]]
        return Graphs(self.at[kept], self.vid[own], graph[self.of[own]], u, v, np.searchsorted(u, np.arange(own.sum() + 1)), self.label[links], self.vlabel[own], self.names, self.vnames)


def walk_from(beside: dict, root) -> tuple[list, dict, dict]:
    """(a walk, what each vertex is reached from, and its other links to vertices before it).

    Depth first, but branches without a closing link come last, and of these their ends: what they are laid on is seldom
    why an image fails."""
    walk, parent, back, stack = [], {root: None}, {}, [(root, None)]
    while stack:  # what is not on the way down leads to a vertex above
        v, up = stack.pop()
        if v in back:
            continue
        parent[v], back[v] = up, [w for w in beside[v] if w in back and w != up]
        walk.append(v)
        stack.extend((w, v) for w in sorted(beside[v], key=lambda w: (-len(beside[w]), str(w))) if w not in back)
    rank = dict.fromkeys(walk, 2)
    for v in reversed(walk):
        rank[v] = 0 if back[v] else rank[v]
        if v != root:
            rank[parent[v]] = min(rank[parent[v]], rank[v], 1)
    return sorted(walk, key=lambda v: (v != root, rank[v])), parent, back


@dataclass
class Stars:
    """A query's vertices by number: the star of each, its links (other end, label), and for each radius which vertices are
    within it of one vertex."""

    star: list
    near: list
    balls: list
    masks: dict

    @classmethod
    @lru_cache(1024)
    def of(cls, q: Query) -> Stars:
        named, at, near = {x[0]: x[1] for x in q.vertices}, {}, []
        for a, b, label, _ in q.edges:
            for v in (a, b):
                if v not in at:
                    at[v] = len(near)
                    near.append([])
            near[at[a]].append((at[b], label))
            near[at[b]].append((at[a], label))
        name, link = [named.get(v, "?") for v in at], np.eye(len(at), dtype=np.int64)
        star = [(name[v], tuple((*k, n) for k, n in Counter((label, name[w]) for w, label in own).items())) for v, own in enumerate(near)]
        for v, own in enumerate(near):
            link[v, [w for w, _ in own]] = 1
        balls = [link > 0]
        while len(balls) < RADIUS:
            balls.append(balls[-1] @ link > 0)
        return cls(star, near, balls, {})

    def explains(self, radius: int, items: int, missing: np.ndarray) -> np.ndarray:
        """For rows of vertices that are missing: whether so many vertices have all of them within a radius."""
        ball, n = self.balls[radius - 1], missing.sum(axis=1)
        out = n <= np.sort(ball.sum(axis=1))[::-1][:items].sum()
        if 0 < items <= 2 and len(ball) <= 64 and out.any():
            bit = np.uint64(1) << np.arange(len(ball), dtype=np.uint64)
            if (radius, items) not in self.masks:
                one = np.where(ball, bit, np.uint64(0)).sum(axis=1, dtype=np.uint64)
                self.masks[radius, items] = ~np.unique(one if items == 1 else one[:, None] | one)
            rows = np.flatnonzero(out & (n > 0))
            left = np.where(missing[rows], bit, np.uint64(0)).sum(axis=1, dtype=np.uint64)
            out[rows] = ((left[:, None] & self.masks[radius, items]) == 0).any(axis=1)
        return out


def explained(q: Query, g: Graphs, items: int, kept: np.ndarray) -> np.ndarray:
    """The graphs kept, less those that so many labels which differ cannot explain.

    Where no label differs within a radius of a query's vertex, its image has the star of it, and so have the images of the
    vertices up to the radius. So each query vertex that no vertex of a graph suits is that near to a label that differs, and
    a few vertices (an edge counts by either end) have all of these around them."""
    s, kept = Stars.of(q), kept.copy()
    places, held = zip(*map(g.alike, s.star), strict=True)
    row = np.flatnonzero(kept)
    kept[row] = s.explains(1, items, ~np.stack([x[row] for x in held], axis=1))
    for radius in range(2, RADIUS + 1):
        if not kept.any():
            break
        places = [x[kept[g.of[x]]] for x in places]
        suits, missing = np.zeros((len(places), len(g.vid)), bool), np.ones((len(kept), len(places)), bool)
        for v, x in enumerate(places):
            suits[v, x] = True
        further = []
        for v, x in enumerate(places):
            for w, label in s.near[v]:  # a place stays if it has, for each link, one of that label to a place of its other end
                size = g.first[x + 1] - g.first[x]
                to = np.arange(size.sum()) - np.repeat(np.cumsum(size) - size - g.first[x], size)
                x = np.unique(g.u[to[suits[w, g.v[to]] & (g.label[to] == g.names.get(label, -1))]])
            further.append(x)
            missing[g.of[x], v] = False
        row, places = np.flatnonzero(kept), further
        kept[row] = s.explains(radius, items, missing[row])
    return kept


def distances(q: Query, g: Graphs, d: Distance, sigma: float, max_steps: int | None = None, asked: np.ndarray | None = None, turn: int = 0) -> list[tuple[int, float, dict | None, bool]]:
    """(number of the graph, least distance, its image, whether the search was complete) of the graphs within sigma and of
    those that were cut off, among the graphs asked. For queries that verify.counted allows. turn: which of its vertices, those
    of fewest places first, a query is walked from."""
    scale, beside, steps_of = float(d.scale), {}, {}
    for a, b, label, _ in q.edges:
        beside.setdefault(a, {})[b] = label
        beside.setdefault(b, {})[a] = label
    n_l = max(1, len(g.names))
    lacking = lambda need, have: sum(np.maximum(0, c - (have[:, g.names[x]] if x in g.names else 0)) for x, c in need.items()) * scale + np.zeros(len(have))
    kept = (g.sizes >= len(beside)) & (g.has.sum(axis=1) >= len(q.edges))
    if asked is not None:
        kept &= asked
    if d.use_e:
        kept &= lacking(Counter(e[2] for e in q.edges), g.has) <= sigma
    if d.use_e and d.use_v and kept.any():
        kept = explained(q, g, int(sigma // scale), kept)
    if not kept.any():
        return []
    if kept.mean() < 0.8:
        g = g.only(kept)
    if len(g.at) > 1 and len(g.vid) * len(beside) > CELLS:
        half = np.arange(len(g.at)) < len(g.at) // 2
        return distances(q, g.only(half), d, sigma, max_steps, None, turn) + distances(q, g.only(~half), d, sigma, max_steps, None, turn)
    n, degree = len(g.vid), np.diff(g.first)
    own = np.bincount(g.u * n_l + g.label, minlength=n * n_l).reshape(n, n_l)
    wanted, place = {x[0]: x[1] for x in q.vertices}, {}
    for v, near in beside.items():
        place[v] = np.where(degree >= len(near), 0.0, INF)
        if d.use_e:
            place[v][lacking(Counter(near.values()), own) > sigma] = INF
        if d.use_v:
            place[v] += scale * (g.vlabel != g.vnames.get(wanted.get(v, "?"), -1))
    alone = dict(place)  # what the links of a place cost by themselves, by the labels of each and of its other end
    if d.use_e and d.use_v:
        kind, counts = (g.label.astype(np.int64) * len(g.vnames) + g.vlabel[g.v]), {}
        for v, near in beside.items():
            alone[v] = place[v].copy()
            for (label, other), c in Counter((x, wanted.get(w, "?")) for w, x in near.items()).items():
                if (label, other) not in counts:
                    one = g.names.get(label, -1), g.vnames.get(other, -1)
                    counts[label, other] = np.bincount(g.u[kind == one[0] * len(g.vnames) + one[1]], minlength=n) if min(one) >= 0 else np.zeros(n, np.int64)
                alone[v] += scale * np.maximum(0, c - counts[label, other])
            place[v][alone[v] > sigma] = INF
    roots = sorted(beside, key=lambda v: (int((place[v] <= sigma).sum()), -len(beside[v]), str(v)))
    root = roots[turn % len(roots)]
    walk, parent, back = walk_from(beside, root)
    for x in {e[2] for e in q.edges}:
        steps_of[x] = np.where(g.label == g.names.get(x, -1), 0.0, scale) if d.use_e else np.zeros(len(g.u))
    empty, rest, least = degree == 0, {v: place[v].copy() for v in walk}, {}
    for v in reversed(walk[1:]):  # rest[v]: from v's place on; least[v]: over the places beside its parent's
        cheapest = np.minimum.reduceat(np.append(steps_of[beside[v][parent[v]]] + rest[v][g.v], INF), g.first[:-1])
        cheapest[empty] = INF
        least[v] = cheapest
        rest[parent[v]] += cheapest
    if not (rest[root] <= sigma).any():
        return []
    column, links = {v: k for k, v in enumerate(walk)}, g.u.astype(np.int64) * (n + 1) + g.v
    best, image = np.full(len(g.at), INF), np.full((len(g.at), len(walk)), -1, np.int64)
    steps, cut, done = np.zeros(len(g.at), np.int64), np.zeros(len(g.at), bool), np.zeros(len(g.at), bool)

    def go(k: int, to: np.ndarray, bound: np.ndarray, limit: float, few: bool, left: np.ndarray, ways: list) -> None:
        graph = g.of[to[:, 0]]
        if few and len(graph):  # the best places of each graph
            order = np.lexsort((degree[to[:, -1]], bound, graph))
            run = graph[order]
            rank = np.arange(len(run)) - np.searchsorted(run, run)
            left[run[rank >= FEW]] = True
            order = np.sort(order[rank < FEW])
            to, bound, graph = to[order], bound[order], graph[order]
        steps[:] += np.bincount(graph, minlength=len(steps))
        if max_steps is not None:
            cut[:] |= (steps > max_steps) & ~done
            done[:] |= cut
        if k == len(walk):
            which, row = np.unique(graph, return_index=True)
            row = row[~done[which]]
            best[graph[row]], image[graph[row]], done[graph[row]] = bound[row], to[row], True
            return
        v, (first, ends_at, extra) = walk[k], ways[k - 1]
        place_of = to[:, column[parent[v]]]
        sizes = first[place_of + 1] - first[place_of]
        ends, begin = np.cumsum(sizes), 0
        while begin < len(to):
            stop = max(begin + 1, int(np.searchsorted(ends, (ends[begin - 1] if begin else 0) + ROWS, "right")))
            row = begin + np.flatnonzero(~done[graph[begin:stop]])
            begin, size = stop, sizes[row]
            link = np.arange(size.sum()) - np.repeat(np.cumsum(size) - size - first[place_of[row]], size)
            row = np.repeat(row, size)
            total = bound[row] + extra[link]
            hit = np.flatnonzero(total <= limit)
            row, y, total = row[hit], ends_at[link[hit]], total[hit]
            free = np.ones(len(row), bool)
            for c in range(k):
                free &= to[row, c] != y
            row, y, total = row[free], y[free], total[free]
            for w in back[v]:
                key = y.astype(np.int64) * (n + 1) + to[row, column[w]]
                where = np.minimum(np.searchsorted(links, key), len(links) - 1)
                total = total + steps_of[beside[v][w]][where]
                hit = (links[where] == key) & (total <= limit)
                row, y, total = row[hit], y[hit], total[hit]
            if len(row):
                go(k + 1, np.concatenate((to[row], y[:, None].astype(np.int32)), axis=1), total, limit, few, left, ways)

    for level in range(int(sigma // scale) + 1):  # no image is nearer than the last level, so that the first one found is the nearest
        left, ways, open_ = np.zeros(len(g.at), bool), [], ~done[g.of]
        for v in walk[1:]:  # links that a branch within this level can take, and what each adds to its bound
            up = parent[v]
            near = np.flatnonzero((open_ & (rest[up] <= level * scale))[g.u])
            extra = steps_of[beside[v][up]][near] + rest[v][g.v[near]] - least[v][g.u[near]]
            fits = (extra <= level * scale) & (alone[v][g.v[near]] <= level * scale) & (alone[up][g.u[near]] <= level * scale)
            near, extra = near[fits], extra[fits]
            ways.append((np.searchsorted(g.u[near], np.arange(n + 1)), g.v[near], extra))
        for few in (True, False):
            start = np.flatnonzero((rest[root] <= level * scale) & ~done[g.of] & (few | left[g.of]))
            if len(start):
                go(1, start.astype(np.int32)[:, None], rest[root][start], level * scale, few, left, ways)
    return [(int(g.at[k]), float(best[k]), {v: int(g.vid[image[k, c]]) for v, c in column.items()} if best[k] < INF else None, not cut[k]) for k in np.flatnonzero((best < INF) | cut).tolist()]


def settled(q: Query, g: Graphs, d: Distance, sigma: float, asked: np.ndarray | None = None) -> list[tuple[int, float, dict | None, bool]]:
    """What `distances` gives without a budget. What one walk leaves open for long another often ends soon, so walks from one
    vertex after the other are tried, TURNS of them for each budget, and budgets grow until none is cut off."""
    out, budget, turn, left = [], STEPS, 0, np.ones(len(g.at), bool) if asked is None else asked
    while left.any():
        found = distances(q, g, d, sigma, budget, left, turn)
        out += [x for x in found if x[3]]
        left = np.isin(g.at, [x[0] for x in found if not x[3]])
        g, left, turn = g.only(left), left[left], turn + 1
        budget *= 1 if turn % TURNS else 4
    return out
