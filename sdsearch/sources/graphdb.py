"""Graph databases: a pair of flat tables keyed by graph, derived from the given tables.

Edges are undirected with src < dst, without loops and repeats. Repeats collapse by least label and weight."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .store import stored
from .tables import EDGE_SCHEMA, VERTEX_SCHEMA, table
from .words import packed_words


@dataclass(frozen=True)
class GraphDb:
    """graphs: the same rows packed, a row a graph, where they have been stored so. texts: the rows that
    words.packed_words makes those graphs of, where they are word graphs."""

    vertices: DataFrame
    edges: DataFrame
    graphs: DataFrame | None = None
    texts: DataFrame | None = None

    def _each(self, change) -> GraphDb:
        return GraphDb(change(self.vertices), change(self.edges), *(None if t is None else change(t) for t in (self.graphs, self.texts)))

    def where(self, condition) -> GraphDb:
        """The graphs whose gid meets a condition."""
        return self._each(lambda t: t.where(condition))

    def sample(self, fraction: float, seed: int = 42) -> GraphDb:
        """A share of the graphs by a hash of their ids."""
        return self.where(F.pmod(F.xxhash64("gid", F.lit(seed)), F.lit(1 << 20)) < int(fraction * (1 << 20)))

    def keep(self, ids: DataFrame) -> GraphDb:
        return self._each(lambda t: t.join(ids, "gid", "left_semi"))

    def gids(self) -> DataFrame:
        return self.vertices.select("gid").distinct() if self.graphs is None else self.graphs.select("gid")

    def count(self) -> int:
        return self.gids().count()

    def stored(self) -> GraphDb:
        """Written once, so that what follows neither derives it again nor carries its plan."""
        flat = GraphDb(stored(self.vertices, "vertices"), stored(self.edges, "edges")) if self.graphs is None else None
        graphs, tasks = stored(pack(flat or self), "graphs"), 2 * self.edges.sparkSession.sparkContext.defaultParallelism
        if graphs.rdd.getNumPartitions() < tasks // 2:  # few bytes may be much work: they are dealt to all tasks
            graphs = stored(graphs.repartition(tasks, "gid"), "graphs")
        return GraphDb(flat.vertices, flat.edges, graphs) if flat else unpack(graphs, self.texts, keep=True)


def normalize(vertices: DataFrame, edges: DataFrame) -> GraphDb:
    """Undirected, without loops and repeats; a missing label is '?' and a missing vertex is added."""
    low, high = F.least("src", "dst"), F.greatest("src", "dst")
    e = edges.where("src is not null and dst is not null and src <> dst").select("gid", low.alias("src"), high.alias("dst"), F.coalesce("elabel", F.lit("?")).alias("elabel"), F.coalesce("eweight", F.lit(0.0)).alias("eweight"))
    e = e.groupBy("gid", "src", "dst").agg(F.min("elabel").alias("elabel"), F.min("eweight").alias("eweight"))
    ends = e.select("gid", F.explode(F.array("src", "dst")).alias("vid"))
    v = vertices.select("gid", "vid", "vlabel", "vweight").unionByName(ends.select("gid", "vid", F.lit(None).cast("string").alias("vlabel"), F.lit(None).cast("double").alias("vweight")))
    v = v.where("vid is not null").groupBy("gid", "vid").agg(F.coalesce(F.min("vlabel"), F.lit("?")).alias("vlabel"), F.coalesce(F.min("vweight"), F.lit(0.0)).alias("vweight"))
    return GraphDb(v, e)


def symmetric(edges: DataFrame) -> DataFrame:
    """gid, u, v and the edge's values, in both directions."""
    return edges.select("*", F.explode(F.array(F.struct(F.col("src").alias("u"), F.col("dst").alias("v")), F.struct(F.col("dst").alias("u"), F.col("src").alias("v")))).alias("uv")).select("gid", "uv.u", "uv.v", "elabel", "eweight")


def pack(db: GraphDb) -> DataFrame:
    """A row a graph: vs and es as sorted arrays of structs, and their sizes."""
    if db.graphs is not None:
        return db.graphs
    vs = db.vertices.groupBy("gid").agg(F.sort_array(F.collect_list(F.struct("vid", "vlabel", "vweight"))).alias("vs"))
    es = db.edges.groupBy("gid").agg(F.sort_array(F.collect_list(F.struct("src", "dst", "elabel", "eweight"))).alias("es"))
    none = F.array().cast("array<struct<src: bigint, dst: bigint, elabel: string, eweight: double>>")
    return vs.join(es, "gid", "left").select("gid", "vs", F.coalesce("es", none).alias("es")).withColumns({"n_v": F.size("vs"), "n_e": F.size("es")})


def unpack(graphs: DataFrame, texts: DataFrame | None = None, keep: bool = False) -> GraphDb:
    """keep: with the packed rows themselves."""
    return GraphDb(graphs.select("gid", F.inline("vs")), graphs.select("gid", F.inline("es")), graphs if keep else None, texts)


def packing(db: GraphDb) -> tuple[DataFrame, Callable]:
    """Rows, and the function that makes their batches packed graphs in the task that reads them: word graphs are made
    of their texts, a slice at a time, as Spark hands graphs over by so many rows whatever they hold."""
    return (pack(db), iter) if db.texts is None else (db.texts, packed_words)


def from_rows(spark: SparkSession, vertices: list, edges: list) -> GraphDb:
    return GraphDb(spark.createDataFrame(vertices, VERTEX_SCHEMA), spark.createDataFrame(edges, EDGE_SCHEMA))


def from_lists(spark: SparkSession, graphs: dict[int, list[tuple[int, int, str]]], vlabels: dict | None = None) -> GraphDb:
    """From {gid: [(a, b, label), ...]} and optionally {(gid, vertex): label}."""
    edges = [(g, a, b, x, 0.0) for g, es in graphs.items() for a, b, x in es]
    vertices = [(g, v, (vlabels or {}).get((g, v), "?"), 0.0) for g, es in graphs.items() for v in sorted({v for a, b, _ in es for v in (a, b)})]
    db = from_rows(spark, vertices, edges)
    return normalize(db.vertices, db.edges)


def _purchases(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row a purchased line: order, customer, brand number, supplier's nation."""
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_quantity", "l_returnflag")
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    brand = F.expr("substring(p_brand, 7)").cast("long")
    parts = table(spark, sf_dir, "part").select("p_partkey", brand.alias("src"))
    suppliers = table(spark, sf_dir, "supplier").select("s_suppkey", (F.lit(100) + F.col("s_nationkey")).cast("long").alias("dst"))
    joined = lines.join(orders, lines["l_orderkey"] == orders["o_orderkey"]).join(parts, lines["l_partkey"] == parts["p_partkey"]).join(suppliers, lines["l_suppkey"] == suppliers["s_suppkey"])
    return joined.select("l_orderkey", "o_custkey", "src", "dst", "l_quantity", "l_returnflag")


def _basket(spark: SparkSession, sf_dir: str, gid: str, flag: bool) -> GraphDb:
    lines = _purchases(spark, sf_dir).withColumn("gid", F.col(gid))
    weight = F.min("l_quantity")
    bucket = F.when(F.col("eweight") <= 40, "a").when(F.col("eweight") <= 47, "b").otherwise("c")
    edges = lines.groupBy("gid", "src", "dst").agg(weight.alias("eweight"), F.min("l_returnflag").alias("flag")).withColumn("elabel", F.col("flag") if flag else bucket)
    nation = table(spark, sf_dir, "nation").join(table(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select((F.lit(100) + F.col("n_nationkey")).cast("long").alias("vid"), "r_name")
    ends = lines.select("gid", F.explode(F.array("src", "dst")).alias("vid")).groupBy("gid", "vid").agg(F.count("*").cast("double").alias("vweight"))
    label = F.when(F.col("vid") < 100, F.concat(F.lit("B"), (F.col("vid") % 5).cast("string"))).otherwise(F.col("r_name"))
    vertices = ends.join(F.broadcast(nation), "vid", "left").select("gid", "vid", label.alias("vlabel"), "vweight")
    return GraphDb(vertices, edges.select("gid", "src", "dst", "elabel", "eweight"))


def basket(spark: SparkSession, sf_dir: str) -> GraphDb:
    """Per customer: brands and supplier nations that were bought together."""
    return _basket(spark, sf_dir, "o_custkey", False)


def basket_flag(spark: SparkSession, sf_dir: str) -> GraphDb:
    """The same with evenly spread labels."""
    return _basket(spark, sf_dir, "o_custkey", True)


def order_bits(spark: SparkSession, sf_dir: str) -> GraphDb:
    """The same per order: mostly single edges."""
    return _basket(spark, sf_dir, "l_orderkey", False)


def word_graphs(texts: DataFrame) -> GraphDb:
    """Of rows (gid, text): the words as vertices, neighbouring different words as edges; rows of one id are one graph.

    Graphs are packed where their texts are read. Only where ids repeat are texts moved, once; ids alone are counted before."""
    low = texts.where("gid is not null").select("gid", F.lower("text").alias("text"))
    repeated = low.groupBy("gid").count().where("count > 1")
    rows = low.select("gid", F.array("text").alias("texts")) if repeated.isEmpty() else low.groupBy("gid").agg(F.collect_list("text").alias("texts"))
    kind = texts.schema["gid"].dataType.simpleString()
    graphs = rows.mapInArrow(packed_words, f"gid {kind}, vs array<struct<vid: bigint, vlabel: string, vweight: double>>, es array<struct<src: bigint, dst: bigint, elabel: string, eweight: double>>")
    return unpack(graphs.withColumns({"n_v": F.size("vs"), "n_e": F.size("es")}), rows, keep=True)


def prose(spark: SparkSession, sf_dir: str) -> GraphDb:
    return word_graphs(table(spark, sf_dir, "documents").select(F.col("doc_id").alias("gid"), "text"))


def passage(spark: SparkSession, sf_dir: str) -> GraphDb:
    return word_graphs(table(spark, sf_dir, "benchmark").select(F.col("item_id").alias("gid"), "text"))


def trail_of(events: DataFrame, gid: Column) -> GraphDb:
    """Hours of the day that follow each other among a graph's events."""
    e = events.select(gid.alias("gid"), "ts", "event_id", "event_type", "value", F.hour("ts").cast("long").alias("h"))
    steps = e.withColumn("n", F.lead("h").over(Window.partitionBy("gid").orderBy("ts", "event_id"))).where("n is not null and n <> h")
    edges = steps.groupBy("gid", F.least("h", "n").alias("src"), F.greatest("h", "n").alias("dst")).agg(F.min("event_type").alias("elabel"), F.min("value").alias("eweight"))
    night = F.when((F.col("h") < 6) | (F.col("h") >= 22), "night").otherwise("day")
    vertices = e.groupBy("gid", "h").agg(F.count("*").cast("double").alias("vweight")).select("gid", F.col("h").alias("vid"), night.alias("vlabel"), "vweight")
    return GraphDb(vertices, edges)


def trail(spark: SparkSession, sf_dir: str) -> GraphDb:
    return trail_of(table(spark, sf_dir, "events"), F.col("user_id"))


def patch(spark: SparkSession, sf_dir: str) -> GraphDb:
    """Per ten vectors: each with its two nearest by cosine distance."""
    rows = table(spark, sf_dir, "embeddings").select(F.expr("vec_id div 10").alias("gid"), "vec_id", F.col("embedding").cast("array<double>").alias("x"), "label")
    pair = rows.alias("p").join(rows.alias("q"), (F.col("p.gid") == F.col("q.gid")) & (F.col("p.vec_id") != F.col("q.vec_id")))
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    cos = dot("p.x", "q.x") / F.sqrt(dot("p.x", "p.x") * dot("q.x", "q.x"))
    near = pair.select("p.gid", F.col("p.vec_id").alias("a"), F.col("q.vec_id").alias("b"), F.round(1 - cos, 4).alias("d"))
    near = near.withColumn("o", F.row_number().over(Window.partitionBy("gid", "a").orderBy("d", "b"))).where("o <= 2")
    edges = near.select("gid", F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst"), "d").groupBy("gid", "src", "dst").agg(F.min("d").alias("eweight"))
    edges = edges.select("gid", "src", "dst", F.when(F.col("eweight") < 0.5, "near").otherwise("far").alias("elabel"), "eweight")
    return GraphDb(rows.select("gid", F.col("vec_id").alias("vid"), F.col("label").cast("string").alias("vlabel"), F.round(F.col("x")[0], 4).alias("vweight")), edges)


def dialog(spark: SparkSession, sf_dir: str) -> GraphDb:
    """Per conversation: turns in a row, a path."""
    t = table(spark, sf_dir, "conversations").select(F.col("conv_id").alias("gid"), F.col("turn").cast("long").alias("turn"), "role", F.length("text").alias("n"))
    w = Window.partitionBy("gid").orderBy("turn")
    steps = t.withColumns({"next": F.lead("turn").over(w), "other": F.lead("role").over(w), "m": F.lead("n").over(w)}).where("next is not null and next <> turn")
    edges = steps.select("gid", F.col("turn").alias("src"), F.col("next").alias("dst"), F.concat_ws("-", "role", "other").alias("elabel"), F.abs(F.col("n") - F.col("m")).cast("double").alias("eweight"))
    return GraphDb(t.groupBy("gid", F.col("turn").alias("vid")).agg(F.min("role").alias("vlabel"), F.min("n").cast("double").alias("vweight")), edges)


def dom(spark: SparkSession, sf_dir: str) -> GraphDb:
    """Per page: the tree of its opening tags."""
    from ..functions.html import page_edges

    rows = page_edges(table(spark, sf_dir, "pages").select(F.col("page_id").alias("gid"), "html"))
    edges = rows.where("parent >= 0").select("gid", F.col("parent").alias("src"), F.col("node").alias("dst"), F.col("parent_tag").alias("elabel"), F.col("depth").cast("double").alias("eweight"))
    return GraphDb(rows.select("gid", F.col("node").alias("vid"), F.col("tag").alias("vlabel"), F.col("depth").cast("double").alias("vweight")), edges)


ALL = {"basket": basket, "basket_flag": basket_flag, "order_bits": order_bits, "prose": prose, "passage": passage, "trail": trail, "patch": patch, "dialog": dialog, "dom": dom}


def stats(db: GraphDb) -> DataFrame:
    """One row: graphs, mean and largest numbers of vertices and edges."""
    per = db.vertices.groupBy("gid").agg(F.count("*").alias("n_v")).join(db.edges.groupBy("gid").agg(F.count("*").alias("n_e")), "gid", "left").withColumn("n_e", F.coalesce("n_e", F.lit(0)))
    return per.agg(F.count("*").alias("graphs"), F.sum("n_v").alias("vertices"), F.sum("n_e").alias("edges"), F.max("n_v").cast("long").alias("max_v"), F.max("n_e").cast("long").alias("max_e"))


def degree_histogram(db: GraphDb) -> DataFrame:
    return symmetric(db.edges).groupBy("gid", "u").agg(F.count("*").alias("degree")).groupBy("degree").agg(F.count("*").alias("n"))


def label_histogram(db: GraphDb) -> DataFrame:
    return db.edges.groupBy("elabel").agg(F.count("*").alias("n"))
