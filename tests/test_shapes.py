"""Shapes, distances and independent sets without Spark, against definitions."""

import random
from itertools import combinations

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from sdsearch.config import SearchConfig
from sdsearch.functions import distance as D
from sdsearch.functions import skeleton as S
from sdsearch.functions.html import tag_tree
from sdsearch.operators import enumerate as en
from sdsearch.operators import mwis, overlap
from sdsearch.operators.verify import Graph, best_image, match_order


def test_catalogue_counts_and_codes_agree():
    shapes = S.catalogue(6)
    assert [sum(s.n_e == m for s in shapes) for m in range(1, 7)] == [1, 1, 3, 5, 12, 30]
    assert len({s.class_key for s in shapes}) == len({S.code_dfs(s.edges) for s in shapes}) == len(shapes)


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 10**9))
def test_codes_ignore_vertex_names(seed):
    r = random.Random(seed)
    s = r.choice(S.catalogue(6))
    names = list(range(50, 50 + s.n_v))
    r.shuffle(names)
    edges = [(names[a], names[b]) if r.random() < 0.5 else (names[b], names[a]) for a, b in s.edges]
    r.shuffle(edges)
    assert S.code_matrix(edges) == s.class_key and S.code_dfs(edges) == S.code_dfs(s.edges) and S.same_class(edges, s.edges)
    sk, vertices, order = S.placed(edges)
    assert [frozenset(edges[k]) for k in order] == [frozenset((vertices[a], vertices[b])) for a, b in sk.edges]


def test_automorphisms_by_trying_all():
    for s in S.catalogue(5):
        assert set(S.automorphisms(s)) == S.automorphisms_naive(s.edges)
        for v, e in zip(s.vperms, s.eperms, strict=True):
            assert all(set(s.edges[e[k]]) == {v[a], v[b]} for k, (a, b) in enumerate(s.edges))


def test_orderings_leave_one_of_each_class():
    for s in S.catalogue(5):
        for image in ([3, 1, 4, 0, 5, 2], [0, 1, 2, 3, 4, 5]):
            own = image[: s.n_v]
            left = [p for p in s.vperms if all(own[p[a]] < own[p[b]] for a, b in s.orderings())]
            assert len(left) == 1


def test_kinds():
    assert S.path(3).kind == "path" and S.star(3).kind == "tree" and S.ring(5).kind == "ring"
    assert S.skeleton_of([(0, 1), (1, 2), (2, 0), (2, 3)]).kind == "cyclic"


def test_contracts_of_score_tables():
    m3 = {("a", "b"): 1.0, ("b", "c"): 1.0, ("a", "c"): 5.0}
    assert not D.validate(m3)["triangle"] and not D.is_metric(D.mutation(score_e=m3))
    assert D.is_metric(D.mutation()) and D.is_metric(D.mutation(score_e={("a", "b"): 1.0}))
    for bad in (lambda: D.mutation(score_e={("a", "b"): -1.0}), lambda: D.Distance("other"), lambda: D.Distance(use_e=False), lambda: D.mixed(-1.0)):
        with pytest.raises(ValueError):
            bad()


def test_config_refuses_unsafe_settings():
    with pytest.raises(ValueError):
        SearchConfig(1, max_edges=0)
    assert SearchConfig(1, strict=True).within(0.5) and not SearchConfig(1, strict=True).within(1)
    assert "sigma" in SearchConfig(2).echo()


SEVEN = ({1: 4.0, 2: 2.0, 3: 1.0, 4: 7.0, 5: 5.0, 6: 6.0, 7: 3.0}, [(4, 6), (4, 1), (5, 1), (5, 7), (2, 3)])


def near(edges, nodes=()):
    out = {n: set() for n in nodes}
    for a, b in edges:
        out.setdefault(a, set()).add(b)
        out.setdefault(b, set()).add(a)
    return out


def test_seven_nodes():
    w, e = SEVEN
    assert mwis.greedy(w, near(e)) == [4, 5, 2]
    assert mwis.exact(w, near(e)) == [1, 2, 6, 7]


def test_small_sets():
    three, e = {1: 2.0, 2: 3.0, 3: 2.0}, [(1, 2), (2, 3)]
    assert mwis.greedy(three, near(e)) == [2] and mwis.weight(three, mwis.exact(three, near(e))) == 4 == mwis.weight(three, mwis.kset_greedy(three, near(e), 2))
    star = {0: 5.0} | {k: 4.0 for k in range(1, 7)}
    links = near([(0, k) for k in range(1, 7)])
    assert mwis.greedy(star, links) == [0] and mwis.weight(star, mwis.exact(star, links)) == 24
    assert mwis.greedy({}, {}) == [] and mwis.exact({}, {}) == [] and mwis.greedy({1: 0.0}, {}) == [1]
    full = near(list(combinations(range(4), 2)))
    assert mwis.greedy({k: float(k) for k in range(4)}, full) == [3] == mwis.exact({k: float(k) for k in range(4)}, full)
    even = {k: 1.0 for k in range(5)}
    assert mwis.independent(mwis.greedy(even, near([(0, 1), (1, 2), (3, 4)])), near([(0, 1), (1, 2), (3, 4)]))


@settings(max_examples=80, deadline=None)
@given(st.integers(0, 10**9))
def test_guarantees_of_greedy_sets(seed):
    r = random.Random(seed)
    n = r.randint(1, 9)
    w = {k: float(r.randint(1, 9)) for k in range(n)}
    e = [p for p in combinations(range(n), 2) if r.random() < 0.4]
    links = near(e, range(n))
    sets = [s for m in range(n + 1) for s in combinations(range(n), m) if mwis.independent(s, links)]
    best, c = max(mwis.weight(w, s) for s in sets), max(map(len, sets))
    assert mwis.weight(w, mwis.exact(w, links)) == best
    for k in (1, 2, 3):
        got = mwis.kset_greedy(w, links, k)
        assert mwis.independent(got, links) and mwis.weight(w, got) >= best / -(-c // k) - 1e-9
        assert all(set(links[v]) & set(got) for v in w if v not in got)
    assert mwis.weight(w, mwis.kset_greedy(w, links, 1)) == mwis.weight(w, mwis.greedy(w, links))
    assert mwis.independent(mwis.random_set(w, links, seed), links)


@settings(max_examples=30, deadline=None)
@given(st.integers(0, 10**9))
def test_gadget_rings_overlap_as_nodes_are_linked(seed):
    r = random.Random(seed)
    n = r.randint(2, 6)
    e = [p for p in combinations(range(n), 2) if r.random() < 0.5]
    edges, rings = mwis.gadget({k: 1.0 for k in range(n)}, e)
    inside = {k: {v for x in ring for v in x} for k, ring in rings.items()}
    assert {(a, b) for a, b in combinations(range(n), 2) if inside[a] & inside[b]} == set(e)
    assert all(S.skeleton_of(ring).kind == "ring" for ring in rings.values()) and len(set(edges)) == len(edges)


def _slow_distance(q, g, d):
    """Over all injective maps, by definition."""
    from itertools import permutations

    vs = sorted({v for e in q.edges for v in e[:2]})
    best = float("inf")
    for image in permutations(g.near, len(vs)):
        to = dict(zip(vs, image, strict=True))
        total = 0.0
        for a, b, label, w in q.edges:
            x = g.near[to[a]].get(to[b])
            if x is None:
                break
            total += d.value(w if d.numeric else label, x[d.numeric]) if d.use_e else 0.0
        else:
            if d.use_v:
                total += sum(d.value(q.vertex(v)[d.numeric], g.vertices[to[v]][d.numeric], True) for v in vs)
            best = min(best, total)
    return best


def _random_graph(r, n, p):
    es = [(a, b, r.choice("abc"), float(r.randint(0, 5))) for a, b in combinations(range(n), 2) if r.random() < p]
    vs = {v: (r.choice("xy"), float(r.randint(0, 3))) for v in range(n)}
    return es, vs


DISTANCES = [D.mutation(), D.mutation(use_v=True), D.mutation(use_e=False, use_v=True), D.linear(), D.linear(use_v=True), D.mutation(score_e={("a", "b"): 1.0, ("b", "c"): 1.0, ("a", "c"): 2.0})]


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 10**9))
def test_bounded_search_equals_all_maps(seed):
    r = random.Random(seed)
    es, vs = _random_graph(r, 6, 0.5)
    g = Graph.of([{"vid": v, "vlabel": x, "vweight": w} for v, (x, w) in vs.items()], [{"src": a, "dst": b, "elabel": x, "eweight": w} for a, b, x, w in es])
    qs, qv = _random_graph(r, r.choice([4, 5]), 0.7)
    if not qs:
        return
    q = en.make_query(0, qs, qv)
    for d in DISTANCES:
        want = _slow_distance(q, g, d)
        best, image, complete = best_image(q, g, d)
        assert best == pytest.approx(want) and complete and (image is None) == (want == float("inf"))
        for sigma in (0.0, 1.0, 2.5):
            best, image, _ = best_image(q, g, d, sigma)
            assert (image is not None) == (want <= sigma) and (image is None or best == pytest.approx(want))


@settings(max_examples=40, deadline=None)
@given(st.integers(0, 10**9))
def test_disjoint_fragments_bound_from_below(seed):
    r = random.Random(seed)
    es, vs = _random_graph(r, 6, 0.6)
    g = Graph.of([{"vid": v, "vlabel": x, "vweight": w} for v, (x, w) in vs.items()], [{"src": a, "dst": b, "elabel": x, "eweight": w} for a, b, x, w in es])
    qs, qv = _random_graph(r, 5, 0.5)
    if not qs:
        return
    q = en.make_query(0, qs, qv)
    features = {s.class_key: s for s in S.catalogue(2)}
    for d, mode in ((D.mutation(), "vertex"), (D.mutation(), "edge"), (D.mutation(use_v=True), "vertex"), (D.linear(), "edge")):
        whole = best_image(q, g, d)[0]
        fs = en.query_fragments(q, features, d, 1, 2)
        chosen = mwis.random_set({f.fid: 1.0 for f in fs}, overlap.neighbours(fs, mode), seed)
        part = [f for f in fs if f.fid in chosen]
        assert overlap.is_partition(part, mode)
        total = sum(best_image(en.make_query(0, [q.edges[k] for k in f.eset], {v: q.vertex(v) for v in f.vset}), g, d)[0] for f in part)
        assert total <= whole + 1e-9


def test_vertex_costs_break_edge_disjoint_bounds():
    d = D.mutation(use_e=False, use_v=True)
    g = Graph.of([{"vid": k, "vlabel": x, "vweight": 0.0} for k, x in enumerate("AXC")], [{"src": 0, "dst": 1, "elabel": "e", "eweight": 0.0}, {"src": 1, "dst": 2, "elabel": "e", "eweight": 0.0}])
    q = en.make_query(0, [(0, 1, "e"), (1, 2, "e")], {0: "A", 1: "B", 2: "C"})
    halves = [en.make_query(0, [q.edges[k]], {v: q.vertex(v) for v in q.edges[k][:2]}) for k in (0, 1)]
    assert best_image(q, g, d)[0] == 1 and sum(best_image(h, g, d)[0] for h in halves) == 2


def test_size_bound_and_step_budget():
    assert overlap.size_bound(10, 3) == 3
    q = en.make_query(0, [(k, k + 1, "a") for k in range(6)])
    g = Graph.of([{"vid": k, "vlabel": "?", "vweight": 0.0} for k in range(10)], [{"src": a, "dst": b, "elabel": "b", "eweight": 0.0} for a, b in combinations(range(10), 2)])
    assert best_image(q, g, D.mutation(), max_steps=3)[2] is False
    assert sorted(match_order(q)) == list(range(6))
    with pytest.raises(ValueError):
        en.make_query(0, [])


def test_connected_edge_sets_are_all():
    edges = [(0, 1), (1, 2), (2, 3), (3, 0), (1, 4), (5, 6)]
    want = {s for m in (1, 2, 3, 4) for s in combinations(range(6), m) if S.connected([edges[k] for k in s])}
    assert set(en.connected_edge_sets(edges, 4)) == want


def test_tag_tree():
    rows = tag_tree("<html><body><p>a<br>b</p><div><p>x</div></body></html>")
    assert [(r[1], r[3], r[4]) for r in rows] == [("html", None, 0), ("body", "html", 1), ("p", "body", 2), ("br", "p", 3), ("div", "body", 2), ("p", "div", 3)]
    assert tag_tree(None) == []


def test_rounds_equal_greedy():
    import random

    r = random.Random(6)
    for _ in range(60):
        n = r.randint(1, 14)
        w = {k: float(r.randint(1, 5)) for k in range(n)}
        near = {k: set() for k in range(n)}
        for a in range(n):
            for b in range(a):
                if r.random() < 0.3:
                    near[a].add(b)
                    near[b].add(a)
        assert sorted(mwis.rounds(w, near)) == sorted(mwis.greedy(w, near)) == sorted(mwis.choose("rounds", w, near))
