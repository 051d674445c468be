"""What findings of size asked for: the same results by plans that grow as the tables do."""

import random

import numpy as np
import pyarrow as pa
import pytest

from sdsearch.config import SearchConfig
from sdsearch.functions.distance import mutation
from sdsearch.operators import features, index, mwis, overlap, together, verify
from sdsearch.operators.enumerate import make_query
from sdsearch.operators import grower
from sdsearch.operators.grower import Batch
from sdsearch.plans import search, workloads
from sdsearch.sources import graphdb


def _rings(spark, copies: int) -> graphdb.GraphDb:
    """Rings with a tail in three labellings, each as often as said."""
    labels = ("abcaab", "abaabb", "bbcaac")
    ends = [(1, 2), (2, 3), (3, 4), (4, 1), (1, 5), (5, 6)]
    return graphdb.from_lists(spark, {3 * n + k: [(a, b, x) for (a, b), x in zip(ends, own, strict=True)] for n in range(copies) for k, own in enumerate(labels)})


def test_f3_equal_distances_are_solved_once_for_all_graphs(spark):
    db, config = _rings(spark, 40).stored(), SearchConfig(3, max_edges=2, algo="per_graph")
    ix = index.build(db, features.all_up_to(2), mutation(edge_only=True))
    q = make_query(0, [(1, 2, "a"), (2, 3, "b"), (3, 4, "c"), (4, 1, "a"), (1, 5, "b"), (5, 6, "b")])
    p = search.plan(ix, [q], config)
    assert "FlatMapGroupsInPandas" not in p.candidates._jdf.queryExecution().toString()  # no group of rows a graph goes to Python
    near, d = overlap.neighbours(p.fragments[0], "vertex"), {}
    for r in p.dist.collect():
        d.setdefault(r["gid"], {})[r["probe"]] = r["d"]
    want = {}
    for r in p.intersection.collect():
        w = {f.fid: x for f in p.fragments[0] if (x := d[r["gid"]].get(p.probe_of[f.class_key, f.vec], 0.0)) > 0}
        want[r["gid"]] = mwis.weight(w, mwis.exact(w, {f: near[f] & set(w) for f in w}))
    assert {r["gid"]: r["lower_bound"] for r in p.candidates.collect()} == {g: x for g, x in want.items() if x <= 3}
    assert len(want) == 120 and len(set(want.values())) > 1


def _random_graph(r, n_v: int, n_e: int) -> tuple[list[dict], list[dict]]:
    ends = sorted({tuple(sorted(r.sample(range(1, n_v + 1), 2))) for _ in range(n_e)})
    return [{"vid": 7 * v, "vlabel": r.choice("xy"), "vweight": 0.0} for v in range(1, n_v + 1)], [{"src": 7 * a, "dst": 7 * b, "elabel": r.choice("aab"), "eweight": 0.0} for a, b in ends]


@pytest.mark.parametrize("use_v", [False, True])
@pytest.mark.parametrize("few,rows", [(8, 1 << 17), (1, 5)])
def test_f4_a_batch_of_graphs_has_the_distances_of_each(monkeypatch, use_v, few, rows):
    monkeypatch.setattr(together, "FEW", few)
    monkeypatch.setattr(together, "ROWS", rows)
    r, d = random.Random(5), mutation(edge_only=not use_v, use_v=use_v)
    graphs = [_random_graph(r, r.randint(2, 12), r.randint(1, 24)) for _ in range(60)]
    batch = pa.RecordBatch.from_pylist([{"gid": k, "vs": vs, "es": es} for k, (vs, es) in enumerate(graphs)])
    seen = set()
    for _ in range(12):
        vs, es = _random_graph(r, 7, 9)
        q = make_query(0, [(e["src"], e["dst"], e["elabel"]) for e in es], {v["vid"]: v["vlabel"] for v in vs})
        if not verify.counted(q, d):
            continue
        for sigma in (0, 1, 3):
            want = {}
            for k, (gv, ge) in enumerate(graphs):
                g = verify.Graph.of(gv, ge)
                least = verify.best_image(q, g, d, sigma)[0]
                assert verify.guided(q, g, verify.Links.of(g), d, sigma)[0] == least
                if least <= sigma:
                    want[k] = least
            got = together.distances(q, together.Graphs.read(Batch.read(batch)), d, sigma)
            assert {k: x for k, x, _, _ in got} == want and all(c for *_, c in got)
            for k, x, to, _ in got:  # the image is one, and costs what is said
                near, names = verify.Graph.of(*graphs[k]).near, {v["vid"]: v["vlabel"] for v in graphs[k][0]}
                assert len(set(to.values())) == len(to)
                cost = sum(near[to[a]][to[b]][0] != label for a, b, label, _ in q.edges)
                assert x == cost + (sum(names[to[v]] != q.vertex(v)[0] for v in to) if use_v else 0)
            seen |= set(want.values())
    assert len(seen) > 2


def test_f4_a_batch_reports_graphs_that_are_cut_off():
    es = [{"src": a, "dst": b, "elabel": "a", "eweight": 0.0} for a in range(1, 9) for b in range(9, 17)]
    vs = [{"vid": v, "vlabel": "x", "vweight": 0.0} for v in range(1, 17)]
    g = together.Graphs.read(Batch.read(pa.RecordBatch.from_pylist([{"gid": 5, "vs": vs, "es": es}])))
    q = make_query(0, [(k, k + 1, "a") for k in range(6)] + [(6, 0, "a")])  # a ring of seven, which two sides cannot hold
    assert together.distances(q, g, mutation(edge_only=True), 0, max_steps=50) == [(0, float("inf"), None, False)]
    assert together.distances(q, g, mutation(edge_only=True), 0) == []


def test_f5_small_shapes_are_counted_as_they_are_grown(monkeypatch):
    r = random.Random(9)
    graphs = [_random_graph(r, r.randint(2, 14), r.randint(1, 40)) for _ in range(30)] + [([], [])]
    batch = Batch.read(pa.RecordBatch.from_pylist([{"gid": k, "vs": vs, "es": es} for k, (vs, es) in enumerate(graphs)]))
    d, rows = mutation(edge_only=True), lambda x: [y.tolist() for y in x]
    for small in (1 << 20, 8):
        monkeypatch.setattr(grower, "ROWS", small)
        for sk in features.all_up_to(3):
            monkeypatch.setattr(grower, "COUNTED_LABELS", 0)
            want = rows(grower.vectors(batch, sk, d))
            monkeypatch.setattr(grower, "COUNTED_LABELS", 8)
            if sk.n_e > 1:  # none of these is grown
                with monkeypatch.context() as m:
                    m.setattr(grower, "embeddings", None)
                    assert rows(grower.vectors(batch, sk, d)) == want
    assert want[0]


@pytest.mark.parametrize("bits", [62, 1])
def test_f5_packed_graphs_are_not_moved_to_be_searched(spark, monkeypatch, bits):
    monkeypatch.setattr(verify, "BITS", bits)
    db, d = _rings(spark, 5).stored(), mutation(edge_only=True)
    queries = [make_query(k, [(1, 2, "a"), (2, 3, "b"), (3, 4, "c"), (4, 1, "a"), (1, 5, x)]) for k, x in ((3, "a"), (40, "b"))]
    pairs = db.gids().selectExpr("gid", "IF(gid % 2 = 0, 3L, 40L) AS qid").unionByName(db.gids().where("gid % 5 = 0").selectExpr("gid", "40L AS qid"))
    packed = verify.search(pairs, db, queries, d, 4)
    assert "Exchange hashpartitioning" not in packed._jdf.queryExecution().executedPlan().toString()
    flat = verify.search(pairs, graphdb.GraphDb(db.vertices, db.edges), queries, d, 4)
    rows = lambda x: {(r["qid"], r["gid"]): r["distance"] for r in x.collect()}
    assert rows(packed) == rows(flat) and {k for k, _ in rows(packed)} == {3, 40}


def test_r03_f2_timings_verify_every_candidate_to_the_end(spark, sf, monkeypatch):
    first, again, ended = workloads.search, verify.search, []

    def to_the_end(pairs, *args, **kinds):
        out = again(pairs, *args, **kinds)
        ended.append((pairs.count(), kinds.get("max_steps"), out.where("not complete").count()))
        return out

    monkeypatch.setattr(workloads, "search", lambda *args, max_steps: first(*args, max_steps=1))  # which cuts all graphs off
    monkeypatch.setattr(verify, "search", to_the_end)
    rows = workloads.timings(spark, sf, edges=6, count=1, m=1).collect()
    assert len(rows) == 3 and all(r["seconds"] > 0 for r in rows)
    assert len(ended) == 1 and ended[0][0] > 0 and ended[0][1:] == (None, 0)


def test_r03_f1_graphs_without_the_stars_of_a_query_are_not_searched():
    d = mutation(use_v=True)
    q = make_query(0, [(1, 2, "a"), (1, 3, "a")], {1: "x", 2: "y", 3: "y"})

    def graph(ends: list[tuple], names: str):
        vs = [{"vid": k, "vlabel": x, "vweight": 0.0} for k, x in enumerate(names)]
        es = [{"src": a, "dst": b, "elabel": "a", "eweight": 0.0} for a, b in ends]
        return together.Graphs.read(Batch.read(pa.RecordBatch.from_pylist([{"gid": 5, "vs": vs, "es": es}])))

    two = graph([(0, 1), (1, 2), (2, 3)], "yxxy")  # each edge of the query is there twice, but no x has two y beside it
    assert together.distances(q, two, d, 0, max_steps=1) == []  # a budget of one step would have left it undecided
    assert [x[1] for x in together.distances(q, two, d, 1)] == [1.0]
    assert not together.explained(q, two, 0, np.ones(1, bool))[0]
    assert [x[1] for x in together.distances(q, graph([(0, 1), (1, 2)], "yxy"), d, 0)] == [0.0]


def test_r03_f1_what_differs_explains_the_stars_around_it():
    r, d, dropped = random.Random(3), mutation(use_v=True), 0
    for _ in range(30):
        vs, es = _random_graph(r, 9, 12)
        q = make_query(0, [(e["src"], e["dst"], e["elabel"]) for e in es], {v["vid"]: v["vlabel"] for v in vs})
        if not verify.counted(q, d):
            continue
        graphs = [_random_graph(r, r.randint(8, 14), r.randint(12, 50)) for _ in range(8)]
        more = [dict(e, elabel=r.choice("ab")) if r.random() < 0.15 else e for e in es]  # the query itself with a few labels changed
        graphs.append((vs, more))
        g = together.Graphs.read(Batch.read(pa.RecordBatch.from_pylist([{"gid": k, "vs": a, "es": b} for k, (a, b) in enumerate(graphs)])))
        for sigma in (0, 1, 2, 3):
            kept = together.explained(q, g, sigma, np.ones(len(graphs), bool))
            least = [verify.best_image(q, verify.Graph.of(*x), d, sigma)[0] for x in graphs]
            assert all(kept[k] for k, x in enumerate(least) if x <= sigma)
            got = {k: x for k, x, _, _ in together.distances(q, g, d, sigma)}
            assert got == {k: x for k, x in enumerate(least) if x <= sigma}
            dropped += int((~kept).sum())
    assert dropped > 20


def test_r03_f1_walks_from_other_vertices_settle_what_one_leaves_open(monkeypatch):
    monkeypatch.setattr(together, "STEPS", 3)
    monkeypatch.setattr(together, "TURNS", 2)
    r, d, cut = random.Random(8), mutation(use_v=True), 0
    for _ in range(60):
        vs, es = _random_graph(r, 7, 9)
        q = make_query(0, [(e["src"], e["dst"], e["elabel"]) for e in es], {v["vid"]: v["vlabel"] for v in vs})
        if not verify.counted(q, d):
            continue
        graphs = [_random_graph(r, r.randint(2, 12), r.randint(1, 40)) for _ in range(9)]
        read = lambda graphs=graphs: together.Graphs.read(Batch.read(pa.RecordBatch.from_pylist([{"gid": k, "vs": a, "es": b} for k, (a, b) in enumerate(graphs)])))
        asked = np.arange(9) != 4
        for sigma in (0, 2):
            want = {k: x for k, g in enumerate(graphs) if asked[k] and (x := verify.best_image(q, verify.Graph.of(*g), d, sigma)[0]) <= sigma}
            got = together.settled(q, read(), d, sigma, asked)
            assert {k: x for k, x, _, _ in got} == want and len(got) == len(want) and all(c for *_, c in got)
            cut += sum(not c for *_, c in together.distances(q, read(), d, sigma, 3, asked))
    assert cut > 20
