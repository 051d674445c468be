"""Registered queries do the whole job: every graph, every word, every text."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from sdsearch.functions import skeleton as S
from sdsearch.functions.distance import mutation
from sdsearch.keys import graphs, relational
from sdsearch.operators import enumerate as enumerate_
from sdsearch.operators import features, grower, verify
from sdsearch.operators.enumerate import make_query
from sdsearch.sources import graphdb

SHIFT = 1000


@pytest.fixture(scope="module")
def shifted(spark, sf, tmp_path_factory):
    """The smallest tables with customers numbered from 1,001."""
    root = str(tmp_path_factory.mktemp("shifted"))
    for name in ("lineitem", "part", "supplier", "nation", "region"):
        spark.read.parquet(f"{sf}/{name}.parquet").write.parquet(f"{root}/{name}.parquet")
    for name, key in (("orders", "o_custkey"), ("customer", "c_custkey")):
        t = spark.read.parquet(f"{sf}/{name}.parquet")
        t.withColumn(key, (F.col(key) + SHIFT).cast(t.schema[key].dataType)).write.parquet(f"{root}/{name}.parquet")
    return root


def _brute(db, edges):
    """gid, least distance of every graph that holds the shape, by trying all placements."""
    near, out = {}, {}
    for r in db.edges.collect():
        g = near.setdefault(r["gid"], {})
        g.setdefault(r["src"], {})[r["dst"]] = g.setdefault(r["dst"], {})[r["src"]] = r["elabel"]
    for gid, g in near.items():
        places = [({}, 0)]
        for a, b, label in edges:
            grown = []
            for to, cost in places:
                for x, y in itertools.product([to[a]] if a in to else set(g) - set(to.values()), [to[b]] if b in to else set(g) - set(to.values())):
                    if x != y and y in g[x]:
                        grown.append((to | {a: x, b: y}, cost + (g[x][y] != label)))
            places = grown
        if places:
            out[gid] = float(min(c for _, c in places))
    return out


@pytest.mark.parametrize("name", ["q6x", "r6"])
def test_distances_of_six_edges_cover_graphs_of_any_id(spark, shifted, name):
    want = _brute(graphs.db(spark, shifted), graphs.FIXED[name])
    assert want and min(want) > 200
    assert {r["gid"]: r["distance"] for r in graphs.QUERIES[f"md_min_{name}"](spark, shifted).collect()} == want


def test_searches_of_six_edges_cover_graphs_of_any_id(spark, shifted):
    want = {g for g, d in _brute(graphs.db(spark, shifted), graphs.FIXED["q6x"]).items() if d <= 2}
    assert want and {r["gid"] for r in graphs.QUERIES["answers_q6"](spark, shifted).collect()} == want
    assert graphs.QUERIES["ablation_exact"](spark, shifted).count() >= len(want)


def test_relational_keys_cover_rows_of_any_id(spark, sf, shifted):
    edges = {tuple(r) for r in graphs.db(spark, shifted).edges.select("gid", "src", "dst", "elabel").collect()}
    assert {tuple(r) for r in relational.QUERIES["rel_explode_edges"](spark, shifted).collect()} == edges
    assert relational.QUERIES["rel_reach"](spark, shifted).select("gid").distinct().count() == len({e[0] for e in edges})
    orders = spark.read.parquet(f"{sf}/orders.parquet").count()
    assert relational.QUERIES["rel_join_outer"](spark, shifted).agg(F.sum("n")).first()[0] == orders


def _name(k):
    return "".join(chr(97 + k // 26**i % 26) for i in (1, 0)) * (1 + k % 5)


def test_word_graphs_have_all_words(spark):
    texts = spark.createDataFrame([(7, " ".join(map(_name, range(300)))), (8, None), (9, "one")], "gid long, text string")
    db = graphdb.word_graphs(texts)
    assert db.edges.count() == 299 and db.vertices.count() == 300


def test_passages_are_asked_whole_and_found_anywhere(spark, tmp_path):
    passages = [(6, " ".join(_name(k) for k in range(20)))]  # the sixth item, of more than twelve words
    common = " ".join(["ab cd"] * 30)
    docs = [(1, f"{common} {passages[0][1]}"), (2, " ".join(_name(k) for k in range(12))), (3, common), (4, passages[0][1])]
    spark.createDataFrame(passages, "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    spark.createDataFrame(docs, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(1, 1, 0), (2, 1, 0)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    got = graphs.QUERIES["workload_passages"](spark, str(tmp_path)).collect()
    assert {(r["sigma"], r["quality"], r["qid"], r["answers"], r["nearest"]) for r in got} == {(s, q, 6, 1, 0.0) for s in (0.0, 1.0, 2.0) for q in (1, None)}


def test_searches_cut_off_are_finished(spark, shifted):
    db, q = graphs.db(spark, shifted), graphs.fixed("q6x")
    pairs = db.gids().withColumn("qid", F.lit(0).cast("long"))
    first = verify.search(pairs, db, [q], graphs.UNIT, 2, max_steps=5)
    assert first.where("not complete").count()
    got = verify.finished(first, db, [q], graphs.UNIT, 2).collect()
    want = {g: d for g, d in _brute(db, graphs.FIXED["q6x"]).items() if d <= 2}
    assert all(r["complete"] for r in got) and len(got) == len(want) and {r["gid"]: r["distance"] for r in got} == want


def _random_graph(rnd):
    edges = {}
    for _ in range(rnd.randint(4, 16)):
        a, b = sorted(rnd.sample(range(9), 2))
        edges[a, b] = rnd.choice("abc")
    return [(a, b, label) for (a, b), label in sorted(edges.items())]


def _connected(rnd):
    edges, n = {}, 1
    for _ in range(rnd.randint(3, 7)):
        a, b = rnd.randrange(n), rnd.randrange(n) if rnd.random() < 0.3 else n
        if a != b:
            edges.setdefault((min(a, b), max(a, b)), rnd.choice("abc"))
            n = max(n, b + 1)
    return [(a, b, label) for (a, b), label in edges.items()]


def test_guided_walks_find_what_plain_searches_find():
    rnd = random.Random(11)
    for _ in range(300):
        es, ends = _random_graph(rnd), _connected(rnd)
        if not ends:
            continue
        # a vertex without links stands last
        rows = [{"src": a, "dst": b, "elabel": x, "eweight": 0.0} for a, b, x in es]
        g = verify.Graph.of([{"vid": v, "vlabel": rnd.choice("xy"), "vweight": 0.0} for v in range(10)], rows)
        q = make_query(0, ends, {v: rnd.choice("xy") for e in ends for v in e[:2]})
        for d in (mutation(edge_only=True), mutation(use_v=True)):
            assert verify.counted(q, d)
            for sigma in (0, 1, 2, verify.INF):
                best, image, complete = verify.guided(q, g, verify.Links.of(g), d, sigma)
                assert complete and best == verify.best_image(q, g, d, sigma)[0]
                assert (image is None) == (best == verify.INF) and (image is None or len(set(image.values())) == len({v for e in ends for v in e[:2]}))


def test_last_edges_counted_by_label_give_the_images_grown(spark, monkeypatch):
    rnd = random.Random(3)
    db = graphdb.from_lists(spark, {g: _random_graph(rnd) for g in range(1, 13)})
    rows = graphdb.pack(db).select("gid", "vs", "es").toArrow().combine_chunks().to_batches()[0]
    batch, unit = grower.Batch.read(rows), mutation(edge_only=True)
    for sk in S.catalogue(4):
        short = sorted(map(str, zip(*(x.tolist() for x in grower.vectors(batch, sk, unit)), strict=True)))
        monkeypatch.setattr(grower, "FEW_LABELS", 0)
        assert short == sorted(map(str, zip(*(x.tolist() for x in grower.vectors(batch, sk, unit)), strict=True)))
        monkeypatch.undo()


def test_word_graphs_move_no_text_and_join_repeated_ids(spark):
    from pyspark.sql.functions import col

    def plan_of(rows):
        return graphdb.word_graphs(rows).edges._jdf.queryExecution().executedPlan().toString()

    once = spark.createDataFrame([(1, "The cat the Cat sat"), (2, None), (3, "cat"), (4, "so so"), (5, "")], "gid long, text string")
    assert "Exchange" not in plan_of(once)
    got = graphdb.word_graphs(once)
    assert sorted(map(tuple, got.edges.collect())) == [(1, 1, 2, "S", 1.0), (1, 1, 3, "S", 3.0)]
    assert sorted(map(tuple, got.vertices.collect())) == [(1, 1, "c", 3.0), (1, 2, "s", 3.0), (1, 3, "t", 3.0)]
    twice = once.withColumn("text", col("text")).union(spark.createDataFrame([(1, "a cat elephants"), (None, "b c")], once.schema))
    assert sorted(map(tuple, graphdb.word_graphs(twice).edges.collect())) == [(1, 1, 2, "S", 1.0), (1, 2, 3, "L", 1.0), (1, 2, 4, "S", 1.0), (1, 2, 5, "S", 3.0)]


def test_shapes_of_word_graphs_are_counted_where_texts_are_read(spark):
    texts = spark.createDataFrame([(k, " ".join(random.Random(k).choices("abcdef", k=20))) for k in range(5)], "gid long, text string")
    db = graphdb.word_graphs(texts)
    got = features.numbers(db, [S.ring(3)])
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert plan.count("MapInArrow") == 1 and "Exchange" not in plan
    want = enumerate_.by_joins(db.edges, S.ring(3), once=True).groupBy("gid").count()
    assert sorted((r["gid"], r["n"]) for r in got.collect()) == sorted(map(tuple, want.collect())) != []


FOLLOWED = [
    ("candidates_by_group", "orders", "o_custkey % 2 = 0"),
    ("distance_validate", "customer", "c_nationkey < 9"),
    ("features_paths", "embeddings", "vec_id < 40"),
    ("features_rings", "embeddings", "vec_id < 40"),
    ("mwis_exact", "customer", "c_custkey % 2 = 0"),
    ("mwis_gadget", "customer", "c_custkey % 2 = 0"),
    ("mwis_greedy", "customer", "c_custkey % 2 = 0"),
    ("mwis_greedy_batch", "customer", "c_custkey % 2 = 0"),
    ("mwis_greedy_rounds", "customer", "c_custkey % 2 = 0"),
    ("mwis_kset2", "customer", "c_custkey % 2 = 0"),
    ("mwis_ratio", "customer", "c_custkey % 2 = 0"),
    ("overlap_edges_edge", "embeddings", "vec_id < 40"),
]


@pytest.mark.parametrize(("name", "table", "some"), FOLLOWED)
def test_results_follow_the_given_table(spark, sf, tmp_path, name, table, some):
    spark.read.parquet(f"{sf}/{table}.parquet").where(some).write.parquet(f"{tmp_path}/{table}.parquet")
    rows = lambda d: sorted(map(tuple, graphs.QUERIES[name](spark, d).collect()))
    assert rows(sf) != rows(str(tmp_path)) != []
