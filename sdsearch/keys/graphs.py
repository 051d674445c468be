"""Registered queries of the search's methods, variants, baselines, measures and workloads, with brute-force SQL."""

from __future__ import annotations

import functools
import json

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..config import SearchConfig
from ..functions import skeleton as S
from ..functions.distance import linear, mutation
from ..operators import contain, enumerate as en, features as feat, index as ix, mwis, overlap, rangequery, selectivity, verify
from ..plans import baselines, metrics, search, workloads
from ..sources import graphdb
from ..sources.graphdb import GraphDb
from ..sources.store import stored
from . import sql

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def key(name: str, oracle: str | None = None):
    def add(f):
        QUERIES[name] = f
        if oracle:
            ORACLES[name] = oracle
        return f

    return add


# Fixed queries on baskets: edges with labels.
FIXED = {
    "p3": [(1, 2, "b"), (2, 3, "c"), (3, 4, "b")],
    "s3": [(1, 2, "b"), (1, 3, "b"), (1, 4, "c")],
    "r4x": [(1, 2, "a"), (2, 3, "b"), (3, 4, "a"), (4, 1, "c")],
    "r4y": [(1, 2, "a"), (2, 3, "b"), (3, 4, "a"), (4, 1, "b")],
    "p4x": [(1, 2, "b"), (2, 3, "c"), (3, 4, "b"), (4, 5, "a")],
    "p4y": [(1, 2, "b"), (2, 3, "b"), (3, 4, "c"), (4, 5, "c")],
    "q6x": [(1, 2, "a"), (2, 3, "b"), (3, 4, "a"), (4, 1, "b"), (1, 5, "b"), (5, 6, "c")],
    "q6y": [(1, 2, "b"), (2, 3, "c"), (3, 4, "a"), (4, 5, "b"), (5, 6, "c"), (6, 7, "a")],
    "r6": [(1, 2, "a"), (2, 3, "b"), (3, 4, "a"), (4, 5, "b"), (5, 6, "a"), (6, 1, "c")],
}
UNIT = mutation(edge_only=True)


def fixed(name: str, qid: int = 0) -> en.Query:
    return en.make_query(qid, FIXED[name])


def sql_shape(name: str) -> tuple[list[tuple[int, int]], list[str]]:
    return [e[:2] for e in FIXED[name]], [e[2] for e in FIXED[name]]


@functools.lru_cache(32)
def db(spark: SparkSession, sf_dir: str, name: str = "basket") -> GraphDb:
    return graphdb.ALL[name](spark, sf_dir).stored()


@functools.lru_cache(32)
def index(spark: SparkSession, sf_dir: str, m: int = 3, name: str = "basket") -> ix.FragmentIndex:
    return ix.build(db(spark, sf_dir, name), feat.all_up_to(m), UNIT)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    config = SearchConfig(2, max_edges=4)
    return search.run(db(spark, sf_dir), index(spark, sf_dir, 4), [fixed("q6x")], config).select("gid", "distance")


BE = f"WITH {sql.BASKET} "
BS = f"WITH {sql.BASKET}, {sql.SYM} "
BSV = f"WITH {sql.BASKET}, {sql.BASKET_V}, {sql.SYM} "

# graph databases --------------------------------------------------------------------------------------------------

_E = "SELECT gid, src, dst, elabel, eweight FROM e"
for _name, _sql in {
    "basket": BE + _E,
    "basket_flag": f"WITH {sql.basket(label='flag')} {_E}",
    "order_bits": f"WITH {sql.basket('l_orderkey')} {_E}",
    "prose": f"WITH {sql.words('documents', 'doc_id')} {_E}",
    "passage": f"WITH {sql.words('benchmark', 'item_id')} {_E}",
    "trail": f"WITH {sql.TRAIL} {_E}",
    "dialog": f"WITH {sql.DIALOG} {_E}",
    "patch": f"WITH {sql.PATCH} {_E}",
}.items():
    key(f"graph_{_name}_edges", _sql)(lambda s, d, n=_name: graphdb.ALL[n](s, d).edges.select("gid", "src", "dst", "elabel", "eweight"))
key("graph_dom_edges")(lambda s, d: graphdb.dom(s, d).edges)
key("graph_basket_vertices", f"WITH {sql.BASKET_V} SELECT gid, vid, vlabel, vweight FROM v")(lambda s, d: graphdb.basket(s, d).vertices)
key("graph_stats", f"""WITH {sql.BASKET}, {sql.BASKET_V}, n AS (SELECT gid, count(*) AS n FROM v GROUP BY gid), m AS (SELECT gid, count(*) AS m FROM e GROUP BY gid)
    SELECT count(*) AS graphs, CAST(sum(n) AS BIGINT) AS vertices, CAST(sum(m) AS BIGINT) AS edges, max(n) AS max_v, max(m) AS max_e FROM n JOIN m USING (gid)""")(lambda s, d: graphdb.stats(graphdb.basket(s, d)))
key("graph_degree_hist", BS + "SELECT degree, count(*) AS n FROM (SELECT gid, u, count(*) AS degree FROM s GROUP BY gid, u) GROUP BY degree")(lambda s, d: graphdb.degree_histogram(db(s, d)))
key("graph_label_hist", BE + "SELECT elabel, count(*) AS n FROM e GROUP BY elabel")(lambda s, d: graphdb.label_histogram(db(s, d)))
key("graph_normalize", BE + "SELECT gid, src, dst, elabel, eweight FROM e")(lambda s, d: _normalized(db(s, d)))
key("graph_pack", BE + "SELECT gid, count(*) AS n_e, string_agg(concat_ws('-', src, dst), ',' ORDER BY src, dst) AS es FROM e GROUP BY gid")(lambda s, d: graphdb.pack(db(s, d)).select("gid", F.col("n_e").cast("long").alias("n_e"), F.array_join(F.transform("es", lambda e: F.concat_ws("-", e["src"], e["dst"])), ",").alias("es")))
key("graph_unpack", BE + "SELECT gid, src, dst, elabel FROM e")(lambda s, d: graphdb.unpack(graphdb.pack(db(s, d))).edges.select("gid", "src", "dst", "elabel"))
key("skeleton_strip", BE + "SELECT gid, src, dst FROM e")(lambda s, d: S.strip(db(s, d).edges))


def _normalized(g: GraphDb) -> DataFrame:
    """The same graphs from edges turned round, repeated and with loops."""
    turned = g.edges.select("gid", F.col("dst").alias("src"), F.col("src").alias("dst"), "elabel", "eweight")
    loops = g.vertices.select("gid", F.col("vid").alias("src"), F.col("vid").alias("dst"), F.lit("a").alias("elabel"), F.lit(0.0).alias("eweight"))
    return graphdb.normalize(g.vertices, turned.unionByName(g.edges).unionByName(loops)).edges


# the catalogue of shapes: (edges, how many)
key("skeleton_catalogue", "SELECT * FROM (VALUES (1, 1), (2, 1), (3, 3), (4, 5), (5, 12)) AS t(n_e, n)")(lambda s, d: S.catalogue_frame(s, S.catalogue(5)).groupBy("n_e").agg(F.count("*").cast("int").alias("n")))
key("skeleton_codes_agree", "SELECT 22 AS by_matrix, 22 AS by_walk")(lambda s, d: s.createDataFrame([(len({x.class_key for x in S.catalogue(5)}), len({S.code_dfs(x.edges) for x in S.catalogue(5)}))], "by_matrix int, by_walk int"))
key("skeleton_automorphisms", "SELECT * FROM (VALUES ('path', 3, 2), ('ring', 6, 12), ('star', 4, 24), ('star', 3, 6), ('ring', 4, 8)) AS t(shape, n_e, automorphisms)")(lambda s, d: s.createDataFrame([(k, n, len(S.automorphisms(getattr(S, k)(n)))) for k, n in (("path", 3), ("ring", 6), ("star", 4), ("star", 3), ("ring", 4))], "shape string, n_e int, automorphisms int"))

# shapes ------------------------------------------------------------------------------------------------------------

SHAPES = {"path2": S.path(2), "path3": S.path(3), "star3": S.star(3), "ring4": S.ring(4)}
for _name, _sk in SHAPES.items():
    _all = sql.placements(list(_sk.edges))
    key(f"frag_{_name}_counts", BS + f"SELECT gid, CAST(count(*) / {len(_sk.vperms)} AS BIGINT) AS n FROM ({_all}) GROUP BY gid")(lambda s, d, k=_sk: en.by_pattern(db(s, d), k, once=True).groupBy("gid").agg(F.count("*").alias("n")))
    _least = sql.least_vector(_sk.perms())
    key(f"index_dict_{_name}", BS + f"SELECT DISTINCT {_least} AS vec FROM ({_all})")(lambda s, d, k=_sk: en.to_images(db(s, d), k, UNIT).select(F.array_join("vec", ",").alias("vec")).distinct())
    key(f"index_postings_{_name}", BS + f"SELECT {_least} AS vec, gid, CAST(count(*) / {len(_sk.vperms)} AS BIGINT) AS n_occ FROM ({_all}) GROUP BY ALL")(lambda s, d, k=_sk: en.to_images(db(s, d), k, UNIT).groupBy(F.array_join("vec", ",").alias("vec"), "gid").agg(F.count("*").alias("n_occ")))
_r6 = S.ring(6)
key("frag_ring6_counts", BS + f"SELECT gid, CAST(count(*) / 12 AS BIGINT) AS n FROM ({sql.placements([(0, 1), (1, 2), (2, 3), (3, 4), (4, 5), (5, 0)])}) GROUP BY gid")(lambda s, d: en.by_pattern(db(s, d), _r6, once=True).groupBy("gid").agg(F.count("*").alias("n")))
_tri = sql.placements([(0, 1), (1, 2), (2, 0)])
for _name, _with in (("trail", sql.TRAIL), ("prose", sql.words("documents", "doc_id"))):
    key(f"frag_triangle_{_name}", f"WITH {_with}, {sql.SYM} SELECT gid, CAST(count(*) / 6 AS BIGINT) AS n FROM ({_tri}) GROUP BY gid")(lambda s, d, n=_name: feat.numbers(graphdb.ALL[n](s, d), [S.ring(3)]).select("gid", "n"))


def _by_size(rows: DataFrame) -> DataFrame:
    sizes = {x.class_key: x.n_e for x in S.catalogue(5)}
    table = F.create_map(*[F.lit(y) for k, n in sizes.items() for y in (k, n)])
    return rows.select("gid", table[F.col("class_key")].alias("n_e")).groupBy("gid", "n_e").agg(F.count("*").alias("n"))


def _growth_sql() -> str:
    parts = [f"SELECT gid, {sk.n_e} AS n_e, count(*) / {len(sk.vperms)} AS c FROM ({sql.placements([sk.edges[k] for k, _ in sk.join_order()])}) GROUP BY gid" for sk in S.catalogue(3)]
    return BS + f"SELECT gid, n_e, CAST(sum(c) AS BIGINT) AS n FROM ({' UNION ALL '.join(parts)}) GROUP BY gid, n_e"


key("frag_by_growth", _growth_sql())(lambda s, d: _by_size(en.by_growth(graphdb.pack(db(s, d)), 3)))
key("frag_by_pattern", _growth_sql())(lambda s, d: _by_size(en.images(db(s, d), S.catalogue(3), UNIT).select("class_key", "gid", F.explode(F.sequence(F.lit(1).cast("long"), "n_occ")))))
_support = " UNION ALL ".join(f"SELECT '{n}' AS shape, count(DISTINCT gid) AS support FROM ({sql.placements(list(k.edges))})" for n, k in SHAPES.items())


def _named_support(s: SparkSession, d: str) -> DataFrame:
    names = F.create_map(*[F.lit(y) for n, k in SHAPES.items() for y in (k.class_key, n)])
    return feat.support(db(s, d), SHAPES.values()).groupBy("class_key").agg(F.count("*").alias("support")).select(names[F.col("class_key")].alias("shape"), "support")


key("class_support", BS + _support)(_named_support)

# containment and distances -----------------------------------------------------------------------------------------

for _n in ("p3", "r4y"):
    _e, _l = sql_shape(_n)
    key(f"contain_shape_{_n}", BS + f"SELECT DISTINCT gid FROM ({sql.placements(_e)})")(lambda s, d, n=_n: contain.by_shape(fixed(n), db(s, d)))
    key(f"contain_labels_{_n}", BS + f"SELECT gid FROM ({sql.least_distance(_e, _l)}) WHERE distance = 0")(lambda s, d, n=_n: contain.with_labels(fixed(n), db(s, d)))
key("contain_whole_graph", f"WITH {sql.basket('l_orderkey')}, {sql.SYM}, n AS (SELECT gid FROM e GROUP BY gid HAVING count(*) = 2) SELECT gid, CAST(min({sql.costs(['a', 'b'])}) AS DOUBLE) AS distance FROM ({sql.placements([(0, 1), (1, 2)])}) WHERE gid IN (SELECT gid FROM n) GROUP BY gid HAVING min({sql.costs(['a', 'b'])}) <= 1")(
    lambda s, d: contain.whole_graph(en.make_query(0, [(1, 2, "a"), (2, 3, "b")]), db(s, d, "order_bits"), UNIT, 1.0)
)
for _n in FIXED:
    _e, _l = sql_shape(_n)
    key(f"md_min_{_n}", BS + sql.least_distance(_e, _l))(lambda s, d, n=_n: verify.minimum(fixed(n), db(s, d), UNIT))
key("md_min_edge_only_joins", BS + sql.least_distance(*sql_shape("p3")))(lambda s, d: verify.joins(db(s, d), fixed("p3"), UNIT))
_VQ = {1: "B1", 2: "ASIA", 3: "B2"}
_VE = [(1, 2, "b"), (2, 3, "c")]
_vjoin = f"({sql.placements([(1, 2), (2, 3)])}) p JOIN v x ON x.gid = p.gid AND x.vid = v1 JOIN v y ON y.gid = p.gid AND y.vid = v2 JOIN v z ON z.gid = p.gid AND z.vid = v3"
_vcost = "CASE WHEN x.vlabel = 'B1' THEN 0 ELSE 1 END + CASE WHEN y.vlabel = 'ASIA' THEN 0 ELSE 1 END + CASE WHEN z.vlabel = 'B2' THEN 0 ELSE 1 END"
for _n, _cost, _dist in (("vertex", _vcost, mutation(use_e=False, use_v=True)), ("both", f"{sql.costs(['b', 'c'])} + {_vcost}", mutation(use_v=True))):
    key(f"md_min_{_n}", BSV + f"SELECT p.gid, CAST(min({_cost}) AS DOUBLE) AS distance FROM {_vjoin} GROUP BY p.gid")(lambda s, d, x=_dist: verify.minimum(en.make_query(0, _VE, _VQ), db(s, d), x))
M2 = {("a", "b"): 1.0, ("b", "c"): 1.0, ("a", "c"): 2.0, ("a", "a"): 0.0, ("b", "b"): 0.0, ("c", "c"): 0.0}
_m2 = " + ".join(f"CASE WHEN l{k} = '{x}' THEN 0 WHEN l{k} IN ({far}) THEN 2 ELSE 1 END" for k, (x, far) in enumerate((("b", "''"), ("c", "'a'"), ("b", "''"))))
key("md_score_matrix", BS + f"SELECT gid, CAST(min({_m2}) AS DOUBLE) AS distance FROM ({sql.placements(sql_shape('p3')[0])}) GROUP BY gid")(lambda s, d: verify.minimum(fixed("p3"), db(s, d), mutation(score_e=M2)))
_LQ = [(1, 2, "?", 40.0), (2, 3, "?", 45.0), (3, 4, "?", 30.0)]
_lcost = "abs(w0 - 40) + abs(w1 - 45) + abs(w2 - 30)"
key("ld_min_edge", BS + f"SELECT gid, min({_lcost}) AS distance FROM ({sql.placements([(1, 2), (2, 3), (3, 4)])}) GROUP BY gid")(lambda s, d: verify.minimum(en.make_query(0, _LQ), db(s, d), linear()))
key("ld_min_both", BSV + f"SELECT p.gid, min(abs(w0 - 40) + abs(w1 - 45) + abs(x.vweight - 2) + abs(y.vweight - 3) + abs(z.vweight - 1)) AS distance FROM {_vjoin} GROUP BY p.gid")(
    lambda s, d: verify.minimum(en.make_query(0, [(1, 2, "?", 40.0), (2, 3, "?", 45.0)], {1: ("?", 2.0), 2: ("?", 3.0), 3: ("?", 1.0)}), db(s, d), linear(use_v=True))
)
key("mixed_min", BS + f"SELECT gid, min({sql.costs(['b', 'c'])} + 0.5 * (abs(w0 - 40) + abs(w1 - 45))) AS distance FROM ({sql.placements([(1, 2), (2, 3)])}) GROUP BY gid")(
    lambda s, d: verify.minimum(en.make_query(0, [(1, 2, "b", 40.0), (2, 3, "c", 45.0)]), db(s, d), _mixed())
)


def _mixed():
    from ..functions.distance import mixed

    return mixed(0.5)


def _checked(s: SparkSession, d: str) -> DataFrame:
    """A table of costs a nation: its segments as labels, at the largest balance of each (x). By the remainder of the nation
    by 3 a cost is the difference, its square, or the sum less 19,000: a metric, hardly one, or one that may be negative."""
    from ..functions.distance import validate

    costs = (lambda a, b: abs(a - b), lambda a, b: (a - b) ** 2, lambda a, b: a + b - 19000)

    def run(batches):
        for batch in batches:
            out = []
            for nation, own in zip(batch["nation"], batch["own"], strict=True):
                x = {r["segment"]: r["x"] for r in own}
                v = validate({(a, b): costs[nation % 3](x[a], x[b]) for a in x for b in x if a < b})
                out.append((nation, v["non_negative"], v["triangle"]))
            yield pd.DataFrame(out, columns=["nation", "non_negative", "triangle"])

    rows = graphdb.table(s, d, "customer").where("c_nationkey is not null and c_mktsegment is not null and c_acctbal is not null")
    rows = rows.groupBy(F.col("c_nationkey").cast("int").alias("nation"), F.col("c_mktsegment").alias("segment")).agg(F.max(F.floor("c_acctbal")).cast("double").alias("x"))
    return rows.groupBy("nation").agg(F.collect_list(F.struct("segment", "x")).alias("own")).mapInPandas(run, "nation int, non_negative boolean, triangle boolean")


_cost_tables = """x AS (SELECT CAST(c_nationkey AS INT) AS n, c_mktsegment AS s, max(floor(c_acctbal)) AS x FROM customer WHERE c_nationkey IS NOT NULL AND c_mktsegment IS NOT NULL AND c_acctbal IS NOT NULL GROUP BY ALL),
    t AS (SELECT a.n, a.s AS a, b.s AS b, CASE WHEN a.s = b.s THEN 0 WHEN a.n % 3 = 0 THEN abs(a.x - b.x) WHEN a.n % 3 = 1 THEN (a.x - b.x) * (a.x - b.x) ELSE a.x + b.x - 19000 END AS cost FROM x a JOIN x b ON a.n = b.n)"""
key("distance_validate", f"WITH {_cost_tables} SELECT n AS nation, bool_and(p.cost >= 0) AS non_negative, bool_and(r.cost <= p.cost + q.cost) AS triangle FROM t p JOIN t q USING (n) JOIN t r USING (n) WHERE p.b = q.a AND r.a = p.a AND r.b = q.b GROUP BY n")(_checked)

# index and range queries -------------------------------------------------------------------------------------------

# labels are reordered by the join order there, so the shapes' own edge order is spelled out here
_classes = {sk.class_key: f"SELECT '{sk.class_key}' AS class_key, gid, {sql.least_vector([tuple([k for k, _ in sk.join_order()].index(i) for i in p) for p in sk.perms()])} AS vec, {len(sk.vperms)} AS auts FROM ({sql.placements([sk.edges[k] for k, _ in sk.join_order()])})" for sk in S.catalogue(3)}
_imgs = "img AS MATERIALIZED (" + " UNION ALL ".join(_classes.values()) + ")"
IMGS = f"WITH {sql.BASKET}, {sql.SYM}, {_imgs} "
key("index_stats", IMGS + "SELECT class_key, count(DISTINCT vec) AS vectors, count(DISTINCT (vec, gid)) AS postings, CAST(round(sum(1.0 / auts)) AS BIGINT) AS occurrences, count(DISTINCT gid) AS graphs FROM img GROUP BY class_key")(lambda s, d: ix.stats(index(s, d)))
_P3 = S.path(3)


def _ranged(kind: str, sigma: float = 1.0):
    def run(s: SparkSession, d: str) -> DataFrame:
        own = ix.locate(index(s, d), _P3.class_key)
        sk, _, order = S.placed(fixed("p3").ends)
        vec = en.least_of(en.fragment_vector(fixed("p3"), sk, [], order, UNIT), sk, UNIT)
        found = rangequery.answer(own, {(sk.class_key, vec): 0}, sigma, kind)
        return found.join(own.dictionary, ["class_key", "seq_id"]).select(F.array_join("vec", ",").alias("vec"), "d")

    return run


_p3n = S.placed([e[:2] for e in FIXED["p3"]])
_p3vec = en.least_of(en.fragment_vector(fixed("p3"), _p3n[0], [], _p3n[2], UNIT), _p3n[0], UNIT)
_d_forms = ", ".join(" + ".join(f"CASE WHEN x[{i + 1}] = '{v}' THEN 0 ELSE 1 END" for i, v in enumerate(form)) for form in en.expand(_p3vec, _p3n[0], UNIT))
_range_sql = IMGS + f"SELECT vec, CAST(d AS DOUBLE) AS d FROM (SELECT vec, least({_d_forms}) AS d FROM (SELECT DISTINCT vec, string_split(vec, ',') AS x FROM img WHERE class_key = '{_P3.class_key}')) WHERE d <= 1"
for _kind in ("scan", "trie", "trie_joins", "pivots", "pieces"):
    key(f"range_{_kind}", _range_sql)(_ranged(_kind))


@functools.lru_cache(4)
def _patch_index(s: SparkSession, d: str) -> ix.FragmentIndex:
    return ix.build(db(s, d, "patch"), [S.path(3)], linear(), "boxes")


def _boxes(kind: str):
    def run(s: SparkSession, d: str) -> DataFrame:
        own, q = _patch_index(s, d), en.make_query(0, [(1, 2, "?", 0.7), (2, 3, "?", 0.75), (3, 4, "?", 0.8)])
        f = [f for f in en.query_fragments(q, own.skeletons, own.distance) if len(f.eset) == 3]
        return rangequery.fragment_distance(own, rangequery.probes(f), 0.15, kind).select("gid", F.round("d", 6).alias("d"))

    return run


for _kind in ("scan", "boxes", "pivots"):
    key(f"range_weights_{_kind}", f"WITH {sql.PATCH}, {sql.SYM} SELECT gid, round(d, 6) AS d FROM (SELECT gid, min(abs(w0 - 0.7) + abs(w1 - 0.75) + abs(w2 - 0.8)) AS d FROM ({sql.placements([(1, 2), (2, 3), (3, 4)])}) GROUP BY gid) WHERE d <= 0.15")(_boxes(_kind))

# weights -----------------------------------------------------------------------------------------------------------

SIGMA = 2
_q6 = en.query_fragments(fixed("q6x"), {k.class_key: k for k in S.catalogue(3)}, UNIT, 1, 3)
_probes = rangequery.probes(_q6)


def _probe_sql(probes: dict, sigma: float = SIGMA) -> str:
    """dist(probe, gid, d): each distinct fragment's least distance to each graph, by all superpositions."""
    by = {sk.class_key: sk for sk in S.catalogue(4)}
    parts = []
    for (k, vec), p in sorted(probes.items(), key=lambda x: x[1]):
        order = [n for n, _ in by[k].join_order()]
        parts.append(f"SELECT {p} AS probe, gid, distance AS d FROM ({sql.least_distance([by[k].edges[n] for n in order], [vec[n] for n in order])}) WHERE distance <= {sigma}")
    return "dist AS MATERIALIZED (" + " UNION ALL ".join(parts) + ")"


_DIST = _probe_sql(_probes)
_N = "(SELECT count(DISTINCT gid) FROM e)"
_names = ", ".join(f"({p})" for p in sorted(_probes.values()))


def _weights_sql(lam: float, where: str = "") -> str:
    return f"WITH {sql.BASKET}, {sql.SYM}, {_DIST} SELECT probe, w, n_hit FROM (SELECT probe, round((coalesce(sum(d), 0) + ({_N} - count(d)) * {lam * SIGMA}) / {_N}, 6) AS w, count(d) AS n_hit FROM (VALUES {_names}) AS t(probe) LEFT JOIN dist USING (probe) GROUP BY probe) {where}"


def _weighted(lam: float):
    def run(s: SparkSession, d: str) -> DataFrame:
        dist = rangequery.fragment_distance(index(s, d), _probes, SIGMA)
        names = s.createDataFrame([(p,) for p in _probes.values()], "probe int")
        return selectivity.weights(dist, index(s, d).n, SIGMA, lam, names).select("probe", F.round("w", 6).alias("w"), "n_hit")

    return run


key("selectivity", _weights_sql(1.0))(_weighted(1.0))
for _lam in (0.0, 0.5, 2.0):
    key(f"selectivity_lambda_{str(_lam).replace('.', '_')}", _weights_sql(_lam))(_weighted(_lam))
key("weak_fragments", _weights_sql(1.0, "WHERE w > 0.1"))(lambda s, d: selectivity.drop_weak(_weighted(1.0)(s, d), 0.1))
_catalog = "cat AS MATERIALIZED (SELECT DISTINCT vec, string_split(vec, ',') AS x FROM img WHERE class_key = '" + _P3.class_key + "')"
_cat_d = "least(" + ", ".join(" + ".join(f"CASE WHEN a.x[{i + 1}] = b.x[{j + 1}] THEN 0 ELSE 1 END" for i, j in enumerate(p)) for p in _P3.perms()) + ")"
key("selectivity_catalog", IMGS + f", {_catalog}, g AS (SELECT a.vec, i.gid, min({_cat_d}) AS dist FROM cat a, cat b JOIN (SELECT DISTINCT vec, gid FROM img WHERE class_key = '{_P3.class_key}') i ON i.vec = b.vec GROUP BY a.vec, i.gid) SELECT vec, CAST(dist AS DOUBLE) AS dist, count(*) AS n_graphs FROM g WHERE dist <= 1 GROUP BY ALL")(
    lambda s, d: selectivity.catalog(ix.locate(index(s, d), _P3.class_key), 1.0).select(F.array_join("vec", ",").alias("vec"), "dist", "n_graphs")
)
key("selectivity_sampled")(lambda s, d: selectivity.sampled(rangequery.fragment_distance(index(s, d), _probes, SIGMA), index(s, d).graphs, SIGMA, 0.3))

# independent sets --------------------------------------------------------------------------------------------------

# customers in sevens are the nodes, by their balance; those of a segment, or of nations with equal remainders by 5, are linked
_SEVENS = """WITH RECURSIVE c AS MATERIALIZED (SELECT CAST(floor(k / 7) AS BIGINT) AS qid, CAST(k - 7 * CAST(floor(k / 7) AS BIGINT) + 1 AS INT) AS fid, w, nation, segment
        FROM (SELECT c_custkey AS k, coalesce(max(floor(abs(c_acctbal))), 0) AS w, min(c_nationkey) % 5 AS nation, min(c_mktsegment) AS segment FROM customer WHERE c_custkey IS NOT NULL GROUP BY c_custkey)),
    l AS MATERIALIZED (SELECT a.qid, a.fid AS a, b.fid AS b FROM c a JOIN c b ON a.qid = b.qid AND a.fid <> b.fid AND (a.nation = b.nation OR a.segment = b.segment)),
    k AS MATERIALIZED (SELECT c.qid, c.fid, w, CAST(1 << (c.fid - 1) AS BIGINT) AS bit, CAST(coalesce(near, 0) AS BIGINT) AS near, row_number() OVER (PARTITION BY c.qid ORDER BY w DESC, c.fid) AS r
        FROM c LEFT JOIN (SELECT qid, a AS fid, bit_or(1 << (b - 1)) AS near FROM l GROUP BY ALL) USING (qid, fid)),
    t AS (SELECT qid, list_reduce(list(near * 256 + bit ORDER BY r), lambda acc, x: CASE WHEN acc & (x >> 8) = 0 THEN acc | (x & 255) ELSE acc END, 0::BIGINT) AS taken FROM k GROUP BY qid),
    best AS (SELECT qid, max(total) AS w FROM (SELECT qid, m, sum(w) AS total FROM k JOIN range(1, 128) AS r(m) ON m & bit <> 0 GROUP BY qid, m HAVING bool_and(near & m = 0)) GROUP BY qid)"""


def _customer_sevens(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    """(nodes: qid, fid, w, n_e; edges: qid, fa, fb) of all customers."""
    qid = F.floor(F.col("k") / 7).cast("long")
    c = graphdb.table(s, d, "customer").where("c_custkey is not null").groupBy(F.col("c_custkey").alias("k")).agg(F.coalesce(F.max(F.floor(F.abs("c_acctbal"))).cast("double"), F.lit(0.0)).alias("w"), (F.min("c_nationkey") % 5).alias("nation"), F.min("c_mktsegment").alias("segment"))
    c = stored(c.select(qid.alias("qid"), (F.col("k") - 7 * qid + 1).cast("int").alias("fid"), "w", F.lit(1).alias("n_e"), "nation", "segment"), "sevens")
    one, two = c.select("qid", F.col("fid").alias("fa"), "nation", "segment"), c.select("qid", F.col("fid").alias("fb"), F.col("nation").alias("n"), F.col("segment").alias("g"))
    return c.select("qid", "fid", "w", "n_e"), one.join(two, "qid").where("fa < fb and (nation = n or segment = g)").select("qid", "fa", "fb")


def _chosen(choose):
    def run(s: SparkSession, d: str) -> DataFrame:
        nodes, edges = _customer_sevens(s, d)
        return choose(nodes, edges).join(nodes, ["qid", "fid"]).select("qid", "fid", "w")

    return run


def _solved(solve, schema: str):
    return lambda s, d: mwis.each_query(mwis.grouped(*_customer_sevens(s, d)), solve, schema)


_taken_sql = _SEVENS + " SELECT qid, fid, w FROM k JOIN t USING (qid) WHERE taken & bit <> 0"
key("mwis_greedy", _taken_sql)(_solved(lambda w, near, size: [(f, w[f]) for f in mwis.greedy(w, near, size)], "fid int, w double"))
key("mwis_greedy_batch", _taken_sql)(_chosen(mwis.choose_batch))
key("mwis_greedy_rounds", _taken_sql)(_chosen(mwis.greedy_rounds))
# several sets may be heaviest: what is compared is their weight
key("mwis_exact", _SEVENS + " SELECT qid, w FROM best")(_solved(lambda w, near, _: [(mwis.weight(w, mwis.exact(w, near)),)], "w double"))
_pairs = """, cand AS MATERIALIZED (SELECT qid, bit AS m, near | bit AS gone, w AS total, 1 AS size, r AS r1, 0 AS r2 FROM k
        UNION ALL SELECT a.qid, a.bit | b.bit, a.near | a.bit | b.near | b.bit, a.w + b.w, 2, a.r, b.r FROM k a JOIN k b ON a.qid = b.qid AND a.r < b.r AND a.near & b.bit = 0),
    g(qid, live, w) AS (SELECT qid, CAST(sum(bit) AS BIGINT), 0::DOUBLE FROM k GROUP BY qid
        UNION ALL SELECT qid, live & ~p.gone, w + p.total FROM (SELECT g.qid, live, g.w, arg_max({'gone': gone, 'total': total}, (total, -size, -r1, -r2)) AS p FROM g JOIN cand c ON c.qid = g.qid AND c.m & live = c.m GROUP BY g.qid, live, g.w))"""
key("mwis_kset2", _SEVENS + _pairs + " SELECT qid, w FROM g WHERE live = 0")(_solved(lambda w, near, size: [(mwis.weight(w, mwis.kset_greedy(w, near, 2, size)),)], "w double"))
key("mwis_ratio", _SEVENS + " SELECT qid, CASE WHEN any_value(best.w) > 0 THEN round(sum(k.w) / any_value(best.w), 6) ELSE 1.0 END AS ratio FROM k JOIN t USING (qid) JOIN best USING (qid) WHERE taken & bit <> 0 GROUP BY qid")(
    lambda s, d: _solved(lambda w, near, size: [(mwis.optimality_ratio(w, near, mwis.greedy(w, near, size)),)], "ratio double")(s, d).select("qid", F.round("ratio", 6).alias("ratio"))
)


def _ring_overlaps(s: SparkSession, d: str) -> DataFrame:
    """The rings of the gadget overlap as the nodes are linked."""

    def rings(w: dict, near: dict, _) -> list[tuple]:
        own = mwis.gadget(w, [(a, b) for a in w for b in near[a] if a < b])[1]
        return [(n, sorted({v for e in r for v in e})) for n, r in own.items()]

    return overlap.build(_solved(rings, "fid int, vset array<int>")(s, d))


key("mwis_gadget", _SEVENS + " SELECT qid, a AS fa, b AS fb FROM l WHERE a < b")(_ring_overlaps)


def _fragment_values() -> str:
    return "f(fid, x) AS (VALUES " + ", ".join(f"({f.fid}, {v})" for f in _q6 for v in f.vset) + ")"


key("overlap_edges_vertex", f"WITH {_fragment_values()} SELECT DISTINCT a.fid AS fa, b.fid AS fb FROM f a JOIN f b ON a.x = b.x AND a.fid < b.fid")(lambda s, d: overlap.build(en.fragments_frame(s, _q6)).select("fa", "fb"))


def _patch_fragments(s: SparkSession, d: str) -> DataFrame:
    """qid, fid, eset of each connected set of one or two edges of the graphs of vectors, numbered by size and edges."""
    fid = (F.row_number().over(Window.partitionBy("gid").orderBy(F.size("eset"), "eset")) - 1).alias("fid")
    return en.by_growth(graphdb.pack(graphdb.patch(s, d)), 2).select(F.col("gid").alias("qid"), fid, "eset")


key("overlap_edges_edge", f"""WITH {sql.PATCH}, m AS (SELECT gid, src, dst, row_number() OVER (PARTITION BY gid ORDER BY src, dst) - 1 AS k FROM e),
    two AS (SELECT a.gid, a.k AS k1, b.k AS k2 FROM m a JOIN m b ON a.gid = b.gid AND a.k < b.k AND (a.src IN (b.src, b.dst) OR a.dst IN (b.src, b.dst))),
    f AS (SELECT gid AS qid, CAST(row_number() OVER (PARTITION BY gid ORDER BY k2 IS NOT NULL, k1, k2) - 1 AS INT) AS fid, k1, k2 FROM (SELECT gid, k AS k1, NULL AS k2 FROM m UNION ALL SELECT * FROM two)),
    part AS (SELECT qid, fid, k1 AS x FROM f UNION ALL SELECT qid, fid, k2 FROM f WHERE k2 IS NOT NULL)
    SELECT DISTINCT a.qid, a.fid AS fa, b.fid AS fb FROM part a JOIN part b ON a.qid = b.qid AND a.x = b.x AND a.fid < b.fid""")(lambda s, d: overlap.build(_patch_fragments(s, d), "edge"))
key("partition_valid", f"WITH {_fragment_values()} SELECT max(c) <= 1 AS valid FROM (SELECT count(*) AS c FROM f WHERE fid IN (0, 5) GROUP BY x)")(lambda s, d: overlap.is_partition_frame(en.fragments_frame(s, _q6).where("fid IN (0, 5)")).select("valid"))
key("partition_size_bound", "SELECT 6 // 2 AS bound")(lambda s, d: s.createDataFrame([(overlap.size_bound(6, 2),)], "bound int"))
key("query_fragments", f"SELECT * FROM (VALUES {', '.join(f'({m}, {sum(len(f.eset) == m for f in _q6)})' for m in (1, 2, 3))}) AS t(n_e, n)")(lambda s, d: en.fragments_frame(s, en.query_fragments(fixed("q6x"), {k.class_key: k for k in S.catalogue(3)}, UNIT, 1, 3)).groupBy(F.size("eset").alias("n_e")).agg(F.count("*").cast("int").alias("n")))

# searches ----------------------------------------------------------------------------------------------------------

_CONFIG = SearchConfig(SIGMA, max_edges=3)


def _answers(names: list[str], config: SearchConfig, m: int = 3):
    def run(s: SparkSession, d: str) -> DataFrame:
        qs = [fixed(n, k) for k, n in enumerate(names)]
        return search.run(db(s, d), index(s, d, m), qs, config).select("qid", "gid", "distance")

    return run


def _answers_sql(names: list[str], test: str) -> str:
    parts = [f"SELECT CAST({k} AS BIGINT) AS qid, gid, distance FROM ({sql.least_distance(*sql_shape(n))}) WHERE distance {test}" for k, n in enumerate(names)]
    return BS + " UNION ALL ".join(parts)


key("answers_q3", _answers_sql(["p3"], "<= 1"))(_answers(["p3"], SearchConfig(1, max_edges=3)))
key("answers_q4", _answers_sql(["p4y"], "<= 2"))(_answers(["p4y"], _CONFIG))
key("answers_q4_ring", _answers_sql(["r4x"], "<= 1"))(_answers(["r4x"], SearchConfig(1, max_edges=3)))
key("answers_q6", _answers_sql(["q6x"], "<= 2"))(_answers(["q6x"], _CONFIG))
key("answers_q6_path", _answers_sql(["q6y"], "<= 1"))(_answers(["q6y"], SearchConfig(1, max_edges=3)))
key("answers_ring6", _answers_sql(["r6"], "<= 1"))(_answers(["r6"], SearchConfig(1, max_edges=3)))
key("answers_strict", _answers_sql(["p4y"], "< 2"))(_answers(["p4y"], SearchConfig(2, strict=True, max_edges=3)))
key("answers_sigma0", _answers_sql(["p4x"], "= 0"))(_answers(["p4x"], SearchConfig(0, max_edges=3)))
key("answers_sigma_all", _answers_sql(["p3"], "<= 3"))(_answers(["p3"], SearchConfig(3, max_edges=3)))
key("answers_batch", _answers_sql(["p3", "s3", "r4y", "p4x"], "<= 1"))(_answers(["p3", "s3", "r4y", "p4x"], SearchConfig(1, max_edges=3)))
key("answers_by_joins", _answers_sql(["p4y"], "<= 1"))(_answers(["p4y"], SearchConfig(1, max_edges=3, verify="joins")))
for _kind in ("trie", "pivots", "pieces"):
    key(f"answers_{_kind}", _answers_sql(["r4y"], "<= 1"))(_answers(["r4y"], SearchConfig(1, max_edges=3, index_kind=_kind)))
for _algo in ("kset", "exact", "random", "single", "edges", "per_graph"):
    key(f"answers_{_algo}", _answers_sql(["q6x"], "<= 1"))(_answers(["q6x"], SearchConfig(1, max_edges=3, algo=_algo)))
key("answers_edge_disjoint", _answers_sql(["q6x"], "<= 2"))(_answers(["q6x"], SearchConfig(2, max_edges=3, disjoint="edge")))
key("answers_eps", _answers_sql(["q6x"], "<= 2"))(_answers(["q6x"], SearchConfig(2, max_edges=3, eps=0.2)))
key("answers_lambda", _answers_sql(["q6x"], "<= 2"))(_answers(["q6x"], SearchConfig(2, max_edges=3, lam=0.5)))


def _catalogued(s: SparkSession, d: str) -> DataFrame:
    from dataclasses import replace

    own = index(s, d)
    own = replace(own, tables={"catalog": selectivity.catalog(own, 2.0)})
    return search.run(db(s, d), own, [fixed("q6x")], SearchConfig(2, max_edges=3, planner="catalogue", eps=0.1)).select("qid", "gid", "distance")


key("answers_catalogue", _answers_sql(["q6x"], "<= 2"))(_catalogued)
key("answers_top_k", BS + f"SELECT gid, distance FROM ({sql.least_distance(*sql_shape('p4y'))}) ORDER BY distance, gid LIMIT 40")(lambda s, d: search.top_k(db(s, d), index(s, d), fixed("p4y"), 40))
_scored_sql = f"SELECT gid, CAST(min({_m2}) AS DOUBLE) AS distance FROM ({sql.placements(sql_shape('p3')[0])}) GROUP BY gid"
_M9 = {k: 9.0 * v for k, v in M2.items()}


@functools.lru_cache(4)
def _scored_index(s: SparkSession, d: str) -> ix.FragmentIndex:
    return ix.build(db(s, d), feat.all_up_to(3), mutation(score_e=_M9))


# costs of 9 and 18 a label: many graphs are far beyond what unit costs could reach
key("answers_top_k_scores", BS + f"SELECT gid, 9 * distance AS distance FROM ({_scored_sql}) ORDER BY distance, gid LIMIT 1200")(lambda s, d: search.top_k(db(s, d), _scored_index(s, d), fixed("p3"), 1200))
key("answers_scores", BS + f"SELECT gid, 9 * distance AS distance FROM ({_scored_sql}) WHERE distance <= 1")(lambda s, d: search.run(db(s, d), _scored_index(s, d), [fixed("p3")], SearchConfig(9, max_edges=3)).select("gid", "distance"))
key("answers_top_k_weights", BS + f"SELECT gid, distance FROM (SELECT gid, min({_lcost}) AS distance FROM ({sql.placements([(1, 2), (2, 3), (3, 4)])}) GROUP BY gid) ORDER BY distance, gid LIMIT 60")(lambda s, d: search.top_k(db(s, d), _weights_index(s, d), en.make_query(0, _LQ), 60, 1.0))
for _algo in ("rounds",):
    key(f"answers_{_algo}", _answers_sql(["q6x"], "<= 1"))(_answers(["q6x"], SearchConfig(1, max_edges=3, algo=_algo)))


@functools.lru_cache(4)
def _weights_index(s: SparkSession, d: str) -> ix.FragmentIndex:
    return ix.build(db(s, d), feat.paths(2), linear())


def _ld_answers(s: SparkSession, d: str) -> DataFrame:
    own = _weights_index(s, d)
    return search.run(db(s, d), own, [en.make_query(0, _LQ)], SearchConfig(3.0, max_edges=2)).select("gid", "distance")


key("answers_ld", BS + f"SELECT gid, distance FROM (SELECT gid, min({_lcost}) AS distance FROM ({sql.placements([(1, 2), (2, 3), (3, 4)])}) GROUP BY gid) WHERE distance <= 3")(_ld_answers)
# the filter alone: intersection over all fragments
_inter = f"WITH {sql.BASKET}, {sql.SYM}, {_DIST} SELECT gid FROM dist GROUP BY gid HAVING count(*) = {len(_probes)}"
key("candidates_intersect", _inter)(lambda s, d: search.plan(index(s, d), [fixed("q6x")], _CONFIG).intersection.select("gid"))
key("candidates_intersect_semi", _inter)(lambda s, d: search.intersect_all(rangequery.fragment_distance(index(s, d), _probes, SIGMA), s.createDataFrame([(0, p) for p in _probes.values()], "qid long, probe int"), "semi").select("gid"))


def _bound_sql() -> str:
    """The bound of the exact best partition is that of the chosen one only by luck, so two fixed fragments are used."""
    a, b = (next(_probes[f.class_key, f.vec] for f in _q6 if f.eset == e) for e in ((0, 1, 2), (4, 5)) if True)
    return f"WITH {sql.BASKET}, {sql.SYM}, {_DIST}, i AS (SELECT gid FROM dist GROUP BY gid HAVING count(*) = {len(_probes)}) SELECT gid, CAST(sum(d) AS DOUBLE) AS lower_bound FROM dist JOIN i USING (gid) WHERE probe IN ({a}, {b}) GROUP BY gid HAVING sum(d) <= {SIGMA}"


def _bounded(s: SparkSession, d: str) -> DataFrame:
    a, b = (next(_probes[f.class_key, f.vec] for f in _q6 if f.eset == e) for e in ((0, 1, 2), (4, 5)))
    dist = rangequery.fragment_distance(index(s, d), _probes, SIGMA)
    inside = search.intersect_all(dist, s.createDataFrame([(0, p) for p in _probes.values()], "qid long, probe int"))
    part = s.createDataFrame([(0, a, 1), (0, b, 1)], "qid long, probe int, times int")
    return search.lower_bound(dist, part, inside).where(F.col("lower_bound") <= SIGMA).select("gid", "lower_bound")


key("candidates_bound", _bound_sql())(_bounded)


def _filtered(names: list[str], choice: str = "w > 0", last: str = "len(rest) = 0") -> str:
    """The filter's tables for fixed queries at sigma 2, fragments of up to 3 edges."""
    shapes = {k.class_key: k for k in S.catalogue(3)}
    own = {n: en.query_fragments(fixed(x, n), shapes, UNIT, 1, 3) for n, x in enumerate(names)}
    numbered = rangequery.probes([f for fs in own.values() for f in fs])
    forms = [(p, k, v) for (k, vec), p in numbered.items() for v in en.expand(vec, shapes[k], UNIT)]
    return sql.filter_tables(IMGS.strip().replace("WITH ", "WITH RECURSIVE ", 1), own, numbered, forms, [("", SIGMA, 1.0, None)], choice, last)


_INSIDE = "FROM hit JOIN need USING (cid, qid) WHERE have = need AND bound <= 2"
key("candidates_batch", _filtered(["q6x", "q6y"]) + f" SELECT CAST(qid AS BIGINT) AS qid, gid, bound AS lower_bound {_INSIDE}")(lambda s, d: search.candidates(index(s, d), [fixed("q6x", 0), fixed("q6y", 1)], _CONFIG))

# baselines ---------------------------------------------------------------------------------------------------------

key("full_scan_q4", BS + f"SELECT CAST(0 AS BIGINT) AS qid, gid, distance FROM ({sql.least_distance(*sql_shape('p4y'))}) WHERE distance <= 2")(lambda s, d: baselines.full_scan(db(s, d), [fixed("p4y")], UNIT, 2))
_r4e = sql_shape("r4y")[0]
_needs = sorted({f.class_key for f in en.query_fragments(fixed("q6x"), {k.class_key: k for k in S.catalogue(3)}, UNIT, 1, 3)})
key("shape_prune_q6", IMGS + f"SELECT gid FROM img WHERE class_key IN ({', '.join(repr(k) for k in _needs)}) GROUP BY gid HAVING count(DISTINCT class_key) = {len(_needs)}")(lambda s, d: baselines.shape_prune(index(s, d), [fixed("q6x")]).select("gid"))
key("shape_exact_q4", BS + f"SELECT DISTINCT gid FROM ({sql.placements(_r4e)})")(lambda s, d: baselines.shape_prune(index(s, d), [fixed("r4y")], db(s, d), True).select("gid"))
key("ablation_intersect_only", _inter)(lambda s, d: baselines.ablation("intersect_only", index(s, d), [fixed("q6x")], _CONFIG).select("gid"))
_reached = "(SELECT qid, gid, count(*) AS reached, sum(d * times) AS b FROM dist JOIN part USING (cid, probe) GROUP BY ALL)"
_ablated = {
    "bound_only": _filtered(["q6x"]) + f" SELECT CAST(qid AS BIGINT) AS qid, gid FROM {_reached} WHERE reached = (SELECT count(*) FROM part) AND b <= 2",
    "single": _filtered(["q6x"], last="step = 1") + f" SELECT CAST(qid AS BIGINT) AS qid, gid {_INSIDE}",
    "edges": _filtered(["q6x"], choice="w > 0 AND n_e = 1") + f" SELECT CAST(qid AS BIGINT) AS qid, gid {_INSIDE}",
}
for _n in ("bound_only", "random", "exact", "kset", "single", "edges", "per_graph"):
    key(f"ablation_{_n}", _ablated.get(_n))(lambda s, d, n=_n: baselines.ablation(n, index(s, d), [fixed("q6x")], _CONFIG))

# features ----------------------------------------------------------------------------------------------------------



def _held_by(skeletons) -> tuple:
    """(SQL, query): how many graphs of vectors hold each of some shapes, by number of edges."""
    parts = [f"SELECT {k.n_e} AS n_e, count(DISTINCT gid) AS graphs FROM ({sql.placements([k.edges[j] for j, _ in k.join_order()])})" for k in skeletons]
    text = f"WITH {sql.PATCH}, {sql.SYM} SELECT n_e, graphs FROM ({' UNION ALL '.join(parts)}) WHERE graphs > 0"

    def run(s: SparkSession, d: str) -> DataFrame:
        sizes = F.create_map(*[F.lit(y) for k in skeletons for y in (k.class_key, k.n_e)])
        return feat.support(db(s, d, "patch"), skeletons).groupBy("class_key").agg(F.count("*").alias("graphs")).select(sizes[F.col("class_key")].alias("n_e"), "graphs")

    return text, run


for _name, _chosen_shapes in (("paths", feat.paths(4)), ("rings", feat.rings(5))):
    _text, _query = _held_by(_chosen_shapes)
    key(f"features_{_name}", _text)(_query)
_frequent = IMGS + f"SELECT class_key, count(DISTINCT gid) AS support FROM img GROUP BY class_key HAVING count(DISTINCT gid) >= 0.5 * {_N}"
key("features_frequent", _frequent)(lambda s, d: s.createDataFrame([(k.class_key, n) for k, n in feat.frequent(db(s, d), 0.5, 3)], "class_key string, support long"))
key("features_discriminative")(lambda s, d: S.catalogue_frame(s, feat.discriminative(db(s, d), feat.all_up_to(4), 1.2)).select("class_key", "n_e", "kind"))
key("features_estimate")(lambda s, d: s.createDataFrame(sorted(feat.estimate_rows(db(s, d), 3, 0.2).items()), "n_e int, expected_rows long"))

# measures ----------------------------------------------------------------------------------------------------------

_names2 = ["p4x", "p4y"]


def _quality(s: SparkSession, d: str) -> DataFrame:
    qs = [fixed(n, k) for k, n in enumerate(_names2)]
    found = search.plan(index(s, d), qs, SearchConfig(1, max_edges=3)).candidates
    return metrics.filter_quality(found, baselines.full_scan(db(s, d), qs, UNIT, 1), qs).select("qid", "n_answers", "false_dismissals")


key("filter_quality", BS + " UNION ALL ".join(f"SELECT CAST({k} AS BIGINT) AS qid, count(*) AS n_answers, CAST(0 AS BIGINT) AS false_dismissals FROM ({sql.least_distance(*sql_shape(n))}) WHERE distance <= 1" for k, n in enumerate(_names2)))(_quality)


def _causes(s: SparkSession, d: str) -> DataFrame:
    qs = [fixed("q6x")]
    return metrics.drop_causes(search.plan(index(s, d), qs, _CONFIG), baselines.shape_prune(index(s, d), qs), index(s, d).graphs, qs)


key("drop_causes", _filtered(["q6x"]) + f" SELECT CAST(h.qid AS BIGINT) AS qid, CAST((SELECT n FROM n) AS BIGINT) - y_struct AS shape, y_struct - y_filter AS distance, y_filter AS kept FROM held h JOIN kept USING (qid)")(_causes)
key("drop_causes_shape", IMGS + f"SELECT {_N} - count(*) AS shape FROM (SELECT gid FROM img WHERE class_key IN ({', '.join(repr(k) for k in _needs)}) GROUP BY gid HAVING count(DISTINCT class_key) = {len(_needs)})")(lambda s, d: _causes(s, d).select("shape"))


def _count_frame(s: SparkSession) -> DataFrame:
    return s.createDataFrame([(0, 20, 5), (1, 60, 20), (2, 140, 35), (3, 290, 0), (4, 700, 350), (5, 25, 15)], "qid long, y_struct long, y_filter long")


_counted = "c(qid, y_struct, y_filter) AS (VALUES (0, 20, 5), (1, 60, 20), (2, 140, 35), (3, 290, 0), (4, 700, 350), (5, 25, 15)), g AS (SELECT *, CASE WHEN y_struct <= 30 THEN 0 WHEN y_struct <= 75 THEN 1 WHEN y_struct <= 150 THEN 2 WHEN y_struct <= 300 THEN 3 WHEN y_struct <= 500 THEN 4 ELSE 5 END AS grp FROM c)"
# customers as queries: all their orders against those that are done, in shares of 40
_ordered = "c AS (SELECT o_custkey AS qid, count(*) AS y_struct, count(*) FILTER (o_orderstatus = 'F') AS y_filter FROM orders WHERE o_custkey IS NOT NULL GROUP BY o_custkey), g AS (SELECT *, CASE WHEN y_struct <= 1.2 THEN 0 WHEN y_struct <= 3 THEN 1 WHEN y_struct <= 6 THEN 2 WHEN y_struct <= 12 THEN 3 WHEN y_struct <= 20 THEN 4 ELSE 5 END AS grp FROM c)"


def _order_counts(s: SparkSession, d: str) -> DataFrame:
    orders = graphdb.table(s, d, "orders").where("o_custkey is not null")
    return orders.groupBy(F.col("o_custkey").alias("qid")).agg(F.count("*").alias("y_struct"), F.count_if(F.col("o_orderstatus") == "F").alias("y_filter"))


key("candidates_by_group", f"WITH {_ordered} SELECT grp, count(*) AS queries, avg(y_struct) AS mean_struct, avg(y_filter) AS mean_filter FROM g GROUP BY grp")(lambda s, d: metrics.by_group(_order_counts(s, d), 40))
key("reduction_ratio", f"WITH {_counted} SELECT grp, count(*) AS queries, CASE WHEN avg(y_filter) > 0 THEN round(avg(y_struct) / avg(y_filter), 6) END AS ratio_of_means, round(avg(CASE WHEN y_filter > 0 THEN y_struct / y_filter END), 6) AS mean_of_ratios FROM g GROUP BY grp")(
    lambda s, d: metrics.reduction(_count_frame(s), 1000).withColumns({"ratio_of_means": F.round("ratio_of_means", 6), "mean_of_ratios": F.round("mean_of_ratios", 6)})
)
key("tightness", _filtered(["q6x"]) + f", a AS ({sql.least_distance(*sql_shape('q6x'))}), c AS (SELECT qid, gid, bound {_INSIDE}) SELECT CAST(qid AS BIGINT) AS qid, gid, bound / distance AS tightness FROM c JOIN a USING (gid) WHERE distance > 0 AND distance <= 2")(lambda s, d: metrics.tightness(search.candidates(index(s, d), [fixed("q6x")], _CONFIG), baselines.full_scan(db(s, d), [fixed("q6x")], UNIT, SIGMA)))
key("partition_report")(lambda s, d: s.createDataFrame([(json.dumps(r),) for r in metrics.partition_report(search.plan(index(s, d), [fixed("q6x"), fixed("q6y", 1)], _CONFIG), _CONFIG)], "report string"))
key("index_size", IMGS + "SELECT count(DISTINCT class_key) AS skeletons, count(DISTINCT (class_key, vec)) AS vectors, count(DISTINCT (class_key, vec, gid)) AS postings FROM img")(lambda s, d: _sized(s, d))


def _sized(s: SparkSession, d: str) -> DataFrame:
    n = metrics.index_size(index(s, d))
    held = index(s, d).dictionary.select("class_key").distinct().count()
    return s.createDataFrame([(held, n["vectors"], n["postings"])], "skeletons long, vectors long, postings long")


# workloads on fixed queries, every number checked by SQL -----------------------------------------------------------

_LABELS = "abacbaabcabaabcaabcbaacb"
_GROWN = {
    "path": lambda m: [(k, k + 1) for k in range(m)],
    "ring": lambda m: [(0, 1), (1, 2), (2, 3), (3, 0), *((0 if k == 4 else k - 1, k) for k in range(4, m))],
    "comb": lambda m: [(k // 2, k + 1) if k % 2 else (k // 2, k + 1) for k in range(m)],
}


def grown_queries(m: int) -> list[en.Query]:
    """A path, a ring with a tail and a tree of forks, of m edges each, with labels of one fixed row."""
    return [en.make_query(n, [(a, b, _LABELS[(k + 3 * n) % len(_LABELS)]) for k, (a, b) in enumerate(shape(m))]) for n, shape in enumerate(_GROWN.values())]


def _counted_workload(name: str, edges: int, m: int, settings: dict[str, SearchConfig]) -> None:
    shapes = {k.class_key: k for k in S.catalogue(m)}
    own = {q.qid: en.query_fragments(q, shapes, UNIT, 1, m) for q in grown_queries(edges)}
    numbered = rangequery.probes([f for fs in own.values() for f in fs])
    forms = [(p, k, v) for (k, vec), p in numbered.items() for v in en.expand(vec, shapes[k], UNIT)]
    at = lambda sk: [tuple([k for k, _ in sk.join_order()].index(i) for i in p) for p in sk.perms()]
    held = " UNION ALL ".join(f"SELECT '{sk.class_key}' AS class_key, gid, {sql.least_vector(at(sk))} AS vec FROM ({sql.placements([sk.edges[k] for k, _ in sk.join_order()])})" for sk in shapes.values())
    images = f"WITH RECURSIVE {sql.BASKET}, {sql.SYM}, img AS MATERIALIZED (SELECT DISTINCT * FROM ({held}))"
    tables = sql.filter_tables(images, own, numbered, forms, [(s, c.sigma, c.lam, c.eps) for s, c in settings.items()])
    oracle = tables + sql.filter_counts(name)
    key(name, oracle)(lambda s, d: workloads.counts(name, index(s, d, m), grown_queries(edges), settings))
    # the reduction of each group and sigma, from the same counts
    if all(c.lam == 1.0 and c.eps is None for c in settings.values()):
        share = "CASE " + " ".join(f"WHEN y_struct <= {g} * {_N} THEN {k}" for k, g in enumerate(metrics.GROUPS[:-1])) + f" ELSE {len(metrics.GROUPS) - 1} END"
        ratio = f"SELECT grp, sigma, count(*) AS queries, CASE WHEN avg(y_filter) > 0 THEN round(avg(y_struct) / avg(y_filter), 6) END AS ratio_of_means, round(avg(CASE WHEN y_filter > 0 THEN y_struct / y_filter END), 6) AS mean_of_ratios FROM (SELECT *, {share} AS grp FROM counted) GROUP BY grp, sigma"
        key(f"{name}_reduction", f"{tables}, counted AS ({sql.filter_counts(name)}) {ratio}")(
            lambda s, d: metrics.reduction(workloads.counts(name, index(s, d, m), grown_queries(edges), settings), index(s, d, m).n).withColumns({"ratio_of_means": F.round("ratio_of_means", 6), "mean_of_ratios": F.round("mean_of_ratios", 6)})
        )


for _edges in (16, 24):
    _counted_workload(f"fixed_sigma_q{_edges}", _edges, 3, {f"sigma={s}": SearchConfig(s, max_edges=3) for s in (1, 2, 3, 4)})
_counted_workload("fixed_lambda_q16", 16, 3, {f"lam={x}": SearchConfig(2, lam=x, max_edges=3) for x in (0.0, 0.25, 0.5, 0.75, 1.0, 2.0, 10.0)})
_counted_workload("fixed_eps_q16", 16, 3, {f"eps={x}": SearchConfig(2, eps=x, max_edges=3) for x in (0.0, 0.1, 0.2, 0.5)})
for _m in (1, 2, 4):
    _counted_workload(f"fixed_fragments_{_m}_q16", 16, _m, {f"m={_m}, sigma={s}": SearchConfig(s, max_edges=_m) for s in (1, 2)})

# the toy of three graphs and two decoys, as a table: a threshold of 1 keeps the first and the third
_TOY_RINGS = {1: ("sdsdsd", "ssdt", [(3, 11, "t")]), 2: ("ssssss", "ssds", [(4, 11, "d")]), 3: ("dsdsds", "ssds", [(5, 11, "s"), (11, 12, "d")]), 5: ("sdsdsd", "tttt", [])}


def _toy_edges(x: str, tail: str, more: list) -> list[tuple]:
    return [(k, k % 6 + 1, c) for k, c in zip(range(1, 7), x, strict=True)] + list(zip((1, 7, 8, 9), (7, 8, 9, 10), tail, strict=True)) + more


_TOY = {g: _toy_edges(*x) for g, x in _TOY_RINGS.items()} | {4: [(k, k + 1, c) for k, c in zip(range(1, 13), "dsdssdsdssds", strict=True)]}
_TOY_Q = _toy_edges("sdsdsd", "ssds", [])
_toy_sql = "WITH s(gid, u, v, elabel, eweight) AS MATERIALIZED (VALUES " + ", ".join(f"({g}, {a}, {b}, '{x}', 0.0), ({g}, {b}, {a}, '{x}', 0.0)" for g, es in _TOY.items() for a, b, x in es) + ") "
_toy_least = sql.least_distance([e[:2] for e in _TOY_Q], [e[2] for e in _TOY_Q])


@functools.lru_cache(4)
def _toy(s: SparkSession) -> tuple[GraphDb, ix.FragmentIndex, ix.FragmentIndex]:
    own = graphdb.from_lists(s, _TOY).stored()
    return own, ix.build(own, feat.all_up_to(4) + [S.ring(6)], UNIT), ix.build(own, feat.all_up_to(1), UNIT)


key("toy_answers", _toy_sql + f"SELECT CAST(gid AS BIGINT) AS gid, distance FROM ({_toy_least}) WHERE distance <= 1")(lambda s, d: search.run(_toy(s)[0], _toy(s)[1], [en.make_query(0, _TOY_Q)], SearchConfig(1, max_edges=6)).select("gid", "distance"))
key("toy_distances", _toy_sql + f"SELECT CAST(gid AS BIGINT) AS gid, distance FROM ({_toy_least})")(lambda s, d: verify.minimum(en.make_query(0, _TOY_Q), _toy(s)[0], UNIT))
key("toy_single_edges_prune", _toy_sql + "SELECT count(DISTINCT gid) AS kept FROM s")(lambda s, d: search.candidates(_toy(s)[2], [en.make_query(0, _TOY_Q)], SearchConfig(1, max_edges=1)).agg(F.count("*").alias("kept")))
_ring6 = sql.least_distance([(k, (k + 1) % 6) for k in range(6)], list("sdsdsd"))
key("toy_ring_prunes", _toy_sql + f"SELECT CAST(gid AS BIGINT) AS gid, distance AS d FROM ({_ring6}) WHERE distance <= 1")(
    lambda s, d: rangequery.fragment_distance(_toy(s)[1], rangequery.probes(en.query_fragments(en.make_query(0, [(k, (k + 1) % 6, c) for k, c in enumerate("sdsdsd")]), _toy(s)[1].skeletons, UNIT, 6, 6)), 1).select("gid", "d")
)

# the same search from a stored and loaded index, from one that was appended to, and from joins -----------------------


def _loaded(s: SparkSession, d: str) -> DataFrame:
    from ..sources.store import workspace

    path = f"{workspace(s)}/saved-{abs(hash(d))}"
    ix.save(index(s, d), path)
    return search.run(db(s, d), ix.load(s, path), [fixed("r4y")], SearchConfig(1, max_edges=3)).select("qid", "gid", "distance")


def _appended(s: SparkSession, d: str) -> DataFrame:
    """Odd graphs added to an index of the even ones, some taken away and added again: all answers."""
    odd, few = db(s, d).where("gid % 2 = 1"), db(s, d).where("gid % 7 = 0")
    own = ix.append(ix.build(db(s, d).where("gid % 2 = 0"), feat.all_up_to(2), UNIT), odd)
    own = ix.compacted(ix.append(ix.remove(own, few.gids()), few))
    return search.run(db(s, d), own, [fixed("r4y")], SearchConfig(1, max_edges=2)).select("qid", "gid", "distance")


key("answers_loaded_index", _answers_sql(["r4y"], "<= 1"))(_loaded)
key("answers_changed_index", _answers_sql(["r4y"], "<= 1"))(_appended)
key("frag_joins_path3", BS + f"SELECT gid, CAST(count(*) / 2 AS BIGINT) AS n FROM ({sql.placements(list(S.path(3).edges))}) GROUP BY gid")(lambda s, d: en.by_joins(db(s, d).edges, S.path(3), once=True).groupBy("gid").agg(F.count("*").alias("n")))
key("full_scan_q3", BS + f"SELECT CAST(0 AS BIGINT) AS qid, gid, distance FROM ({sql.least_distance(*sql_shape('p3'))}) WHERE distance <= 1")(lambda s, d: baselines.full_scan(db(s, d), [fixed("p3")], UNIT, 1))
key("features_estimate_whole", IMGS + ", k AS (SELECT class_key, round(sum(1.0 / auts)) AS n FROM img GROUP BY class_key) SELECT n_e, CAST(sum(n) AS BIGINT) AS expected_rows FROM k JOIN (VALUES " + ", ".join(f"('{x.class_key}', {x.n_e})" for x in S.catalogue(3)) + ") AS t(class_key, n_e) USING (class_key) GROUP BY n_e")(lambda s, d: s.createDataFrame(sorted(feat.estimate_rows(db(s, d), 3, 1.0).items()), "n_e int, expected_rows long"))

# workloads ---------------------------------------------------------------------------------------------------------

key("workload_sigma_q16")(lambda s, d: workloads.sweep_sigma(s, d, 16, 4, (1, 2, 3, 4), 4, min_rare=5))
key("workload_sigma_q24")(lambda s, d: workloads.sweep_sigma(s, d, 24, 4, (1, 2, 3, 4), 4, min_rare=7))
key("workload_lambda")(lambda s, d: workloads.sweep_lambda(s, d, count=3, lams=(0.0, 0.5, 1.0, 2.0)))
key("workload_max_edges")(lambda s, d: workloads.sweep_max_edges(s, d, count=3, ms=(1, 2, 3, 4)))
key("workload_eps")(lambda s, d: workloads.sweep_eps(s, d, count=3))
key("workload_partitions")(lambda s, d: workloads.partitions(s, d, count=3))
key("workload_even_labels")(lambda s, d: workloads.even_labels(s, d, count=3))
key("workload_other_graphs")(lambda s, d: workloads.other_graphs(s, d, count=3))
key("workload_vertex_labels")(lambda s, d: workloads.vertex_labels(s, d, count=3))
key("workload_feature_sets")(lambda s, d: workloads.feature_sets(s, d, count=3))
key("workload_passages")(lambda s, d: workloads.passages(s, d))
key("workload_quality")(lambda s, d: workloads.quality(s, d))
key("answers_q16")(lambda s, d: workloads.large_answers(s, d, 16))
key("answers_q24")(lambda s, d: workloads.large_answers(s, d, 24))
key("workload_timings")(lambda s, d: workloads.timings(s, d))
key("workload_reductions")(lambda s, d: workloads.reductions(s, d, count=4))
