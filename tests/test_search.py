"""The search on hand-made graphs and on the smallest tables, against full scans."""

from dataclasses import replace

import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from sdsearch.config import SearchConfig
from sdsearch.functions import skeleton as S
from sdsearch.functions import udfs
from sdsearch.functions.distance import linear, mutation
from sdsearch.keys import graphs as keys
from sdsearch.operators import contain, features, grower, index, overlap, rangequery, selectivity, verify
from sdsearch.operators.enumerate import by_growth, by_joins, by_pattern, images, make_query, query_fragments, to_images
from sdsearch.plans import baselines, metrics, sampler, search
from sdsearch.sources import graphdb, tables


def ring(x):
    return [(k, k % 6 + 1, c) for k, c in zip(range(1, 7), x, strict=True)]


def tail(x):
    return list(zip((1, 7, 8, 9), (7, 8, 9, 10), x, strict=True))


Q = ring("sdsdsd") + tail("ssds")
TOY = {
    1: ring("sdsdsd") + tail("ssdt") + [(3, 11, "t")],
    2: ring("ssssss") + tail("ssds") + [(4, 11, "d")],
    3: ring("dsdsds") + tail("ssds") + [(5, 11, "s"), (11, 12, "d")],
    4: [(k, k + 1, c) for k, c in zip(range(1, 13), "dsdssdsdssds", strict=True)],
    5: ring("sdsdsd") + tail("tttt"),
}
D = mutation(edge_only=True)


@pytest.fixture(scope="module")
def toy(spark):
    return graphdb.from_lists(spark, TOY).stored()


@pytest.fixture(scope="module")
def toy_index(toy):
    return index.build(toy, features.all_up_to(4) + [S.ring(6)], D)


@pytest.fixture(scope="module")
def baskets(spark, sf):
    return graphdb.basket(spark, sf).where("gid < 60").stored()


@pytest.fixture(scope="module")
def basket_index(baskets):
    return index.build(baskets, features.all_up_to(3), D)


def found(rows):
    return {(r["qid"], r["gid"]): r["distance"] for r in rows.collect()}


def test_toy_distances_and_answers(toy, toy_index):
    q = make_query(0, Q)
    assert {r["gid"]: r["distance"] for r in verify.minimum(q, toy, D).collect()} == {1: 1, 2: 3, 3: 0, 5: 4}
    assert {g for _, g in found(search.run(toy, toy_index, [q], SearchConfig(1, max_edges=6)))} == {1, 3}
    assert {r["gid"] for r in contain.by_shape(q, toy).collect()} == {1, 2, 3, 5}
    assert {r["gid"] for r in contain.with_labels(q, toy).collect()} == {3}
    assert {r["gid"] for r in baselines.shape_prune(toy_index, [q], toy, True).collect()} == {1, 2, 3, 5}


def test_single_edges_prune_nothing_but_a_ring_does(toy, toy_index):
    q = make_query(0, Q)
    edges = index.build(toy, features.all_up_to(1), D)
    assert search.candidates(edges, [q], SearchConfig(1, max_edges=1)).count() == 5
    left = {r["gid"] for r in search.candidates(toy_index, [q], SearchConfig(1, max_edges=6)).collect()}
    assert {1, 3} <= left <= {1, 3, 5}


def test_weights_of_toy_fragments(spark, toy_index):
    q = make_query(0, ring("sdsdsd"))
    for sigma, want in ((1, 0.4), (2, 0.8)):
        f = [f for f in query_fragments(q, toy_index.skeletons, D, 6, 6)]
        dist = rangequery.fragment_distance(toy_index, rangequery.probes(f), sigma)
        assert [round(r["w"], 6) for r in selectivity.weights(dist, 5, sigma).collect()] == [want]


@pytest.mark.parametrize(
    "change",
    [{}, {"lam": 0.0, "eps": None}, {"lam": 2.0}, {"eps": 0.3}, {"eps": 99.0}, {"max_edges": 2}, {"min_edges": 2}, {"disjoint": "edge"}, {"algo": "kset"}, {"algo": "exact"}, {"algo": "random"}, {"algo": "single"}, {"algo": "edges"}, {"algo": "per_graph"}, {"index_kind": "trie"}, {"index_kind": "pivots"}, {"index_kind": "pieces"}, {"strict": True}, {"sigma": 0}, {"sigma": 6}, {"sigma": -1}],
    ids=str,
)
def test_every_setting_gives_the_full_scan(baskets, basket_index, change):
    queries = [keys.fixed("q6x", 0), keys.fixed("p4y", 1), make_query(2, [(1, 2, "zz"), (2, 3, "a")])]
    config = replace(SearchConfig(1, max_edges=3), **change)
    want = {k: d for k, d in found(baselines.full_scan(baskets, queries, D)).items() if config.within(d)}
    assert found(search.run(baskets, basket_index, queries, config)) == want


def test_candidates_shrink_with_sigma_and_sit_inside_shape_candidates(baskets, basket_index):
    q = [keys.fixed("q6x")]
    shape = {r["gid"] for r in baselines.shape_prune(basket_index, q).collect()}
    last = set()
    for sigma in (0, 1, 2):
        inner = {r["gid"] for r in search.plan(basket_index, q, SearchConfig(sigma, max_edges=3)).intersection.collect()}
        assert last <= inner <= shape
        last = inner


def test_absent_shapes_and_small_queries(spark, baskets, basket_index):
    triangle = make_query(0, [(1, 2, "a"), (2, 3, "a"), (3, 1, "a")])
    assert search.candidates(basket_index, [triangle], SearchConfig(3, max_edges=3)).count() == 0
    rings = index.build(baskets, [S.ring(4)], D)
    assert search.candidates(rings, [make_query(0, [(1, 2, "a")])], SearchConfig(1)).count() == baskets.count()
    apart = make_query(0, [(1, 2, "a"), (3, 4, "b")])
    assert found(search.run(baskets, basket_index, [apart], SearchConfig(1, max_edges=3))) == {k: d for k, d in found(baselines.full_scan(baskets, [apart], D)).items() if d <= 1}


def test_empty_database(spark):
    none = graphdb.from_rows(spark, [], [])
    own = index.build(none, features.all_up_to(2), D)
    assert own.n == 0 and search.run(none, own, [keys.fixed("p3")], SearchConfig(1, max_edges=2)).count() == 0


def test_weights_and_linear_searches(baskets):
    own = index.build(baskets, features.all_up_to(2), linear(), "boxes")
    q = make_query(0, [(1, 2, "?", 40.0), (2, 3, "?", 45.0), (3, 4, "?", 30.0)])
    want = {k: d for k, d in found(baselines.full_scan(baskets, [q], linear())).items() if d <= 4}
    for kind in ("scan", "boxes", "pivots"):
        assert found(search.run(baskets, own, [q], SearchConfig(4, max_edges=2, index_kind=kind))) == want


def test_vertex_costs(baskets):
    d = mutation(use_v=True)
    own = index.build(baskets, features.all_up_to(2), d)
    q = make_query(0, [(1, 2, "b"), (2, 3, "c")], {1: "B1", 2: "ASIA", 3: "B2"})
    for kind in ("scan", "trie", "pivots", "pieces"):
        assert found(search.run(baskets, own, [q], SearchConfig(2, max_edges=2, index_kind=kind))) == {k: x for k, x in found(baselines.full_scan(baskets, [q], d)).items() if x <= 2}


def test_numeric_fixture(spark):
    vectors = {1: (1, 2, 3), 2: (3, 2, 1), 3: (1, 2, 5), 4: (9, 9, 9), 5: (2, 2, 2)}
    rows = [(g, k, k + 1, "?", float(w)) for g, ws in vectors.items() for k, w in enumerate(ws)]
    db = graphdb.from_rows(spark, [(g, k, "?", 0.0) for g in vectors for k in range(4)], rows).stored()
    own = index.build(db, [S.path(3)], linear())
    q = make_query(0, [(0, 1, "?", 3.0), (1, 2, "?", 2.0), (2, 3, "?", 1.0)])
    for kind in ("scan", "boxes", "pivots"):
        hits = rangequery.fragment_distance(own, rangequery.probes(query_fragments(q, own.skeletons, linear())), 2, kind)
        assert {r["gid"]: r["d"] for r in hits.collect()} == {1: 0, 2: 0, 3: 2, 5: 2}


def test_structures_refuse_what_they_cannot_hold(baskets, basket_index):
    odd = index.build(baskets, [S.path(1)], mutation(score_e={("a", "b"): 1.0, ("b", "c"): 1.0, ("a", "c"): 5.0}))
    with pytest.raises(ValueError):
        index.build_pivots(odd)
    with pytest.raises(ValueError):
        rangequery.boxes(basket_index, {}, 1)
    with pytest.raises(ValueError):
        rangequery.pieces(odd, {}, 1)
    assert index.choose(linear()) == "boxes" and index.choose(D) == "trie"


def test_growth_finds_what_patterns_find(baskets):
    few = baskets.where("gid < 12")
    grown = {r["class_key"]: r["count"] for r in by_growth(graphdb.pack(few), 4).groupBy("class_key").count().collect()}
    for s in features.all_up_to(4):
        assert by_pattern(few, s, once=True).count() == grown.get(s.class_key, 0)
        assert by_pattern(few, s).count() == len(s.vperms) * grown.get(s.class_key, 0)


def test_index_survives_saving_and_changes(spark, baskets, basket_index, tmp_path):
    index.save(basket_index, str(tmp_path / "ix"))
    back = index.load(spark, str(tmp_path / "ix"))
    q, config = [keys.fixed("q6x")], SearchConfig(1, max_edges=3)
    want = found(search.run(baskets, basket_index, q, config))
    assert found(search.run(baskets, back, q, config)) == want
    half = index.build(baskets.where("gid % 2 = 0"), features.all_up_to(3), D)
    whole = index.append(half, baskets.where("gid % 2 = 1"))
    assert whole.n == basket_index.n and found(search.run(baskets, whole, q, config)) == want
    with pytest.raises(ValueError):
        index.append(half, baskets.where("gid < 10"))
    less = index.remove(basket_index, baskets.where("gid < 30").gids())
    assert found(search.run(baskets, less, q, config)) == {k: d for k, d in want.items() if k[1] >= 30}
    assert index.locate(basket_index, S.path(2).class_key).dictionary.select("class_key").distinct().count() == 1


def test_sampled_queries(baskets):
    qs = sampler.sample(baskets, 8, 5)
    assert len(qs) == 5 and all(len(q.edges) == 8 and S.connected(q.ends) for q in qs)
    assert [q.edges for q in qs] == [q.edges for q in sampler.sample(baskets, 8, 5)]
    zero = found(baselines.full_scan(baskets, qs, D, 0))
    assert {k for k, _ in zero} == {q.qid for q in qs}
    assert all(sum(e[2] in "bc" for e in q.edges) >= 2 for q in sampler.sample(baskets, 6, 4, min_rare=2))


def test_measures(baskets, basket_index):
    qs = sampler.sample(baskets, 6, 3, min_rare=1)
    config = SearchConfig(1, max_edges=3)
    p = search.plan(basket_index, qs, config)
    quality = metrics.filter_quality(p.candidates, baselines.full_scan(baskets, qs, D, 1), qs).collect()
    assert all(r["false_dismissals"] == 0 and r["y_filter"] == r["n_answers"] + r["false_candidates"] for r in quality)
    causes = metrics.drop_causes(p, baselines.shape_prune(basket_index, qs), basket_index.graphs, qs).collect()
    assert all(r["shape"] + r["distance"] + r["kept"] == basket_index.n and r["distance"] >= 0 for r in causes)
    tight = metrics.tightness(p.candidates, search.run(baskets, basket_index, qs, config)).collect()
    assert all(0 <= r["tightness"] <= 1 for r in tight)
    assert all(0 <= w <= 1 for w in p.weights.values())
    assert all(overlap.is_partition(fs) for fs in p.chosen.values())
    assert metrics.timed(lambda: basket_index.graphs, 1) > 0


def test_features(baskets):
    common = dict((s.class_key, n) for s, n in features.frequent(baskets, 0.9, 3))
    pairs = {r["class_key"]: r["count"] for r in features.support(baskets, features.all_up_to(3)).groupBy("class_key").count().collect()}
    assert common == {k: n for k, n in pairs.items() if n >= 0.9 * baskets.count()}
    assert {s.n_e for s in features.discriminative(baskets, features.all_up_to(4), 1.01)} >= {1}
    assert features.estimate_rows(baskets, 2, 1.0)[1] == baskets.edges.count()
    for name in ("all_up_to", "paths", "rings", "frequent", "discriminative"):
        features.select(name, baskets, 3)


def test_growing_within_graphs_equals_joins(baskets, monkeypatch):
    few = graphdb.GraphDb(baskets.vertices, baskets.edges).where("gid < 25")
    for d in (D, mutation(use_v=True), linear(use_v=True), mutation(use_e=False, use_v=True)):
        for s in [*features.all_up_to(3), S.ring(4), S.star(4)]:
            joined = to_images(few, s, d).groupBy("class_key", "gid", "vec").agg(F.count("*").alias("n_occ"))
            grown = images(few, [s], d)
            assert not joined.exceptAll(grown).count() and not grown.exceptAll(joined).count()
    order = lambda rows: sorted(map(repr, rows.collect()))
    assert order(by_pattern(few, S.path(3))) == order(by_joins(few.edges, S.path(3)))


def test_memory_bounds_of_growth_change_nothing(baskets, monkeypatch):
    import numpy as np

    es = [(int(r["src"]), int(r["dst"])) for r in baskets.edges.where("gid = 7").collect()]
    table = graphdb.pack(baskets.where("gid = 7")).toArrow().select(["gid", "vs", "es"]).to_batches()[0]
    whole = {s.class_key: grower.vectors(grower.Batch.read(table), s, D) for s in features.all_up_to(4)}
    monkeypatch.setattr(grower, "ROWS", 7)
    for s in features.all_up_to(4):
        assert all(np.array_equal(a, b) for a, b in zip(whole[s.class_key], grower.vectors(grower.Batch.read(table), s, D), strict=True))
    assert len(es) > 10 and [len(b.column("gid")) for b in grower.batches_of([table])] == [1]


def test_an_index_is_built_without_moving_graphs(baskets, basket_index):
    plan = images(baskets, features.all_up_to(4), D)._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan
    part = index.locate(basket_index, S.path(2).class_key).postings
    assert "PartitionFilters: [isnotnull(class_key" in part._jdf.queryExecution().executedPlan().toString().replace("\n", " ")


def test_edge_disjoint_parts_need_a_distance_without_vertices(spark):
    db = graphdb.from_lists(spark, {1: [(1, 2, "a"), (2, 3, "a")]}, {(1, 1): "x", (1, 2): "y", (1, 3): "x"}).stored()
    own = index.build(db, features.all_up_to(1), mutation(use_v=True))
    q = make_query(0, [(1, 2, "a"), (2, 3, "a")], {1: "x", 2: "z", 3: "x"})
    assert found(search.run(db, own, [q], SearchConfig(1, max_edges=1))) == {(0, 1): 1.0}
    with pytest.raises(ValueError):
        search.plan(own, [q], SearchConfig(1, max_edges=1, disjoint="edge"))


@pytest.mark.parametrize("d", [mutation(score_e={("a", "b"): 7.0, ("b", "c"): 7.0, ("a", "c"): 14.0}), linear(), mutation(use_v=True)], ids=["scores", "weights", "vertices"])
def test_the_closest_graphs_under_any_costs(baskets, d):
    own = index.build(baskets, features.all_up_to(2), d)
    q = make_query(0, [(1, 2, "c", 40.0), (2, 3, "c", 45.0), (3, 4, "c", 1.0)], {v: ("?", 2.0) for v in range(1, 5)})
    want = sorted((x, g) for (_, g), x in found(baselines.full_scan(baskets, [q], d)).items())
    for k in (3, 40, 1000):
        assert [(r["distance"], r["gid"]) for r in search.top_k(baskets, own, q, k).collect()] == want[:k]


def test_stored_structures_answer_after_loading(spark, baskets, tmp_path):
    for kind, d in (("boxes", linear()), ("pivots", D), ("trie", D)):
        own = index.build(baskets, features.all_up_to(2), d, kind)
        index.save(own, str(tmp_path / kind))
        back = index.load(spark, str(tmp_path / kind))
        f = query_fragments(make_query(0, [(1, 2, "b", 40.0), (2, 3, "c", 45.0)]), own.skeletons, d)
        rows = lambda i, k: sorted(map(tuple, rangequery.fragment_distance(i, rangequery.probes(f), 1, k).collect()))
        assert back.kind == kind and set(back.tables) == set(own.tables) and rows(back, None) == rows(own, "scan")
    assert rows(own, "trie_joins") == rows(own, "scan") == rows(index.compacted(own), None)


def test_graph_files(spark, baskets, tmp_path):
    few = baskets.where("gid < 8")
    tables.write_transactions(few.vertices, few.edges, str(tmp_path / "g"))
    v, e = tables.read_transactions(spark, str(tmp_path / "g"))
    assert not v.exceptAll(few.vertices.select(v.columns)).count() and not few.edges.select(e.columns).exceptAll(e).count()
    for fmt in ("csv", "json", "parquet"):
        tables.write(few.edges.select("gid", "src", "dst", "elabel", "eweight"), str(tmp_path / fmt), fmt)
        assert tables.read_edges(spark, str(tmp_path / fmt), fmt).count() == few.edges.count()
    tables.write(few.edges, "few_edges", "view")
    assert spark.table("few_edges").count() == few.edges.count()
    scores = {("a", "b"): 1.0, ("b", "a"): 1.0, ("a", "c"): 2.0, ("c", "a"): 2.0}
    assert tables.read_score_matrix(tables.score_matrix(spark, scores)) == scores


def test_normalize(spark):
    db = graphdb.from_rows(spark, [(1, 1, None, None)], [(1, 2, 1, "b", 2.0), (1, 1, 2, "a", 3.0), (1, 3, 3, "a", 1.0), (1, 2, 3, None, None), (1, None, 2, "a", 1.0)])
    out = graphdb.normalize(db.vertices, db.edges)
    assert {tuple(r) for r in out.edges.collect()} == {(1, 1, 2, "a", 2.0), (1, 2, 3, "?", 0.0)}
    assert {r["vid"] for r in out.vertices.collect()} == {1, 2, 3}


def test_sql_functions(spark):
    udfs.register(spark)
    assert tuple(spark.sql("SELECT sd_mutation(array('a', 'b'), array('a', 'c')), sd_linear(array(1D, 2D), array(2D, 4D))").head()) == (1.0, 3.0)
    assert spark.sql("SELECT sd_class_key(array(named_struct('a', 5, 'b', 7), named_struct('a', 7, 'b', 9)))").head()[0] == S.path(2).class_key
    assert spark.sql("SELECT * FROM sd_fragments('1-2,2-3,3-1', 2)").count() == 6
    assert tuple(spark.sql("SELECT cost FROM sd_superpositions('1-2-a,2-3-b', '4-5-a,5-6-c', 1.0)").head()) == (1.0,)
    assert spark.sql("SELECT * FROM sd_dom_edges('<a><b></b></a>')").count() == 2
    assert spark.sql("SELECT * FROM sd_word_edges('to be to', 5)").count() == 2
    assert spark.sql("SELECT sd_lower_bound(d, i) FROM VALUES (1D, true), (2D, false), (4D, true) AS t(d, i)").head()[0] == 5.0


def test_filter_plans_run_no_python_and_no_cartesian_product(basket_index):
    p = search.candidates(basket_index, [keys.fixed("q6x")], SearchConfig(1, max_edges=3))
    text = p._jdf.queryExecution().executedPlan().toString()
    assert not any(x in text for x in ("Python", "Arrow", "CartesianProduct", "BroadcastNestedLoopJoin"))


def test_entry_and_registration(spark):
    rows = entry.entry(spark).collect()
    assert len(rows) == 89 and max(r["distance"] for r in rows) == 2
    assert set(entry.oracle_sql()) <= set(entry.queries())
