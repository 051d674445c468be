"""The fragment index: per shape a dictionary of label vectors, and postings from vector to graph ids.

The dictionary has at most one row a distinct vector of a shape; postings hold ids only. On disk both are partitioned
by shape, so that a query reads the shapes it has; large shapes are further cut by a hash of the graph id."""

from __future__ import annotations

import json
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from ..functions.distance import Distance, is_metric
from ..functions.skeleton import Skeleton
from ..sources.graphdb import GraphDb
from ..sources.store import stored
from .enumerate import images

#: Vectors of a dictionary that the driver may hold as a trie; beyond it the trie stays a table.
SMALL = 200_000


@dataclass(frozen=True)
class FragmentIndex:
    """dictionary: class_key, seq_id, vec. postings: class_key, seq_id, gid, n_occ. graphs: gid. size: of the dictionary.

    tables: what range queries of this kind descend."""

    dictionary: DataFrame
    postings: DataFrame
    graphs: DataFrame
    skeletons: dict[str, Skeleton]
    distance: Distance
    n: int
    kind: str = "scan"
    tables: dict = field(default_factory=dict)
    size: int = 0

    @property
    def max_edges(self) -> int:
        return max((s.n_e for s in self.skeletons.values()), default=0)


def seq_id(column="vec"):
    return F.xxhash64("class_key", F.array_join(F.transform(column, lambda x: x.cast("string")), "\x1f"))


def choose(d: Distance) -> str:
    """The structure that suits a distance: sequences for labels, boxes for weights, pivots for other metrics."""
    if d.numeric:
        return "boxes"
    return "pivots" if (d.score_e or d.score_v) and is_metric(d) else "trie"


def build(db: GraphDb, skeletons, d: Distance, kind: str | None = None) -> FragmentIndex:
    """Graphs are packed (one shuffle, none if they are stored so) and their images grown within them; the structure that
    range queries descend is built here, once."""
    found = images(db, list(skeletons), d).withColumn("seq_id", seq_id())
    postings = stored(found.select("class_key", "seq_id", "vec", "gid", "n_occ"), "postings", "class_key")
    dictionary = stored(postings.select("class_key", "seq_id", "vec").distinct(), "dictionary", "class_key")
    graphs = stored(db.gids(), "gids")
    index = FragmentIndex(dictionary, postings.select("class_key", "seq_id", "gid", "n_occ"), graphs, {s.class_key: s for s in skeletons}, d, graphs.count(), kind or choose(d), size=dictionary.count())
    check_ids(index)
    return structured(index)


def structured(index: FragmentIndex) -> FragmentIndex:
    """With the stored tables of its kind. A dictionary of at most SMALL vectors is descended by the driver instead."""
    tables: dict = {}
    if index.kind == "trie" and index.size > SMALL:
        tables["trie"] = stored(build_trie(index), "trie", "class_key")
    elif index.kind == "boxes":
        rows, pages = build_boxes(index)
        tables["boxes"] = (stored(rows, "box_rows", "class_key"), stored(pages, "box_pages", "class_key"))
    elif index.kind == "pivots":
        rows, pivots = build_pivots(index)
        tables["pivots"] = (stored(rows, "pivot_rows", "class_key"), pivots)
    return replace(index, tables=tables)


def check_ids(index: FragmentIndex) -> None:
    """Hashes name vectors: two vectors under one name are refused."""
    if not index.dictionary.groupBy("class_key", "seq_id").count().where("count > 1").isEmpty():
        raise ValueError("two vectors share an id")


def locate(index: FragmentIndex, class_key: str) -> FragmentIndex:
    """The part of one shape: its partition of the tables, which are stored by shape, is all that is read."""
    only = F.col("class_key") == class_key
    own = {name: tuple(x.where(only) if isinstance(x, DataFrame) else x for x in t) if isinstance(t, tuple) else t.where(only) for name, t in index.tables.items() if name != "local"}
    return replace(index, dictionary=index.dictionary.where(only), postings=index.postings.where(only), skeletons={k: s for k, s in index.skeletons.items() if k == class_key}, tables=own)


def save(index: FragmentIndex, path: str, buckets: int | None = None) -> None:
    """Tables partitioned by shape, postings sorted by vector, the structures, and the parameters.

    buckets: files of a shape, by a hash of the graph (None: as many as tasks that run at once)."""
    buckets = buckets or max(8, index.graphs.sparkSession.sparkContext.defaultParallelism)
    index.dictionary.write.mode("overwrite").partitionBy("class_key").parquet(f"{path}/dictionary")
    part = F.pmod(F.xxhash64("gid"), F.lit(buckets))
    index.postings.withColumn("bucket", part).repartition("class_key", "bucket").sortWithinPartitions("class_key", "bucket", "seq_id").write.mode("overwrite").partitionBy("class_key").parquet(f"{path}/postings")
    index.graphs.write.mode("overwrite").parquet(f"{path}/graphs")
    extra: dict = {}
    for name, t in index.tables.items():
        for k, x in enumerate(t if isinstance(t, tuple) else (t,)):
            if isinstance(x, DataFrame):
                x.write.mode("overwrite").partitionBy("class_key").parquet(f"{path}/{name}{k}")
                extra.setdefault(name, []).append(x.schema.json())
            elif name == "pivots":
                extra["chosen"] = x
    describe(index, path, extra)


def describe(index: FragmentIndex, path: str, tables: dict | None = None) -> None:
    """The parameters beside the tables; n is -1 for an index that a stream adds to."""
    d = index.distance
    about = {"skeletons": [[k, [list(e) for e in s.edges]] for k, s in index.skeletons.items()], "distance": [d.kind, d.use_e, d.use_v, d.score_e, d.score_v, d.scale], "n": index.n, "kind": index.kind, "size": index.size, "tables": tables or {}}
    index.graphs.sparkSession.createDataFrame([(json.dumps(about),)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/about")


def load(spark: SparkSession, path: str) -> FragmentIndex:
    from ..functions.skeleton import skeleton_of

    about = json.loads(spark.read.text(f"{path}/about").head()[0])
    kind, use_e, use_v, *scores, scale = about["distance"]
    scores = [tuple(map(tuple, s)) if s else None for s in scores]
    skeletons = {k: skeleton_of([tuple(e) for e in edges]) for k, edges in about["skeletons"]}
    # partition names come back as strings whatever they look like
    read = lambda name, cols: spark.read.schema(cols).parquet(f"{path}/{name}")
    vec = "array<double>" if kind == "linear" else "array<string>"
    tables: dict = {}
    for name, schemas in about["tables"].items():
        if name != "chosen":
            parts = tuple(read(f"{name}{k}", schema).select(*schema.names) for k, schema in enumerate(StructType.fromJson(json.loads(x)) for x in schemas))
            tables[name] = parts[0] if name == "trie" else (*parts, about["tables"]["chosen"]) if name == "pivots" else parts
    dictionary = read("dictionary", f"seq_id long, vec {vec}, class_key string").select("class_key", "seq_id", "vec")
    postings = read("postings", "seq_id long, gid long, n_occ long, class_key string").select("class_key", "seq_id", "gid", "n_occ")
    graphs = spark.read.parquet(f"{path}/graphs").select("gid")
    own = FragmentIndex(dictionary, postings, graphs, skeletons, Distance(kind, use_e, use_v, *scores, scale), about["n"], about["kind"], tables, about["size"])
    if own.n >= 0:
        return own
    dictionary = stored(dictionary.distinct(), "dictionary", "class_key")
    return structured(replace(own, dictionary=dictionary, n=graphs.count(), size=dictionary.count()))


def append(index: FragmentIndex, db: GraphDb) -> FragmentIndex:
    """With further graphs; ids already there are refused."""
    more = build(db, index.skeletons.values(), index.distance, index.kind)
    if not more.graphs.join(index.graphs, "gid", "left_semi").isEmpty():
        raise ValueError("a graph id is indexed already")
    dictionary = stored(index.dictionary.unionByName(more.dictionary).distinct(), "dictionary", "class_key")
    return structured(replace(index, dictionary=dictionary, postings=index.postings.unionByName(more.postings), graphs=index.graphs.unionByName(more.graphs), n=index.n + more.n, size=dictionary.count()))


def compacted(index: FragmentIndex) -> FragmentIndex:
    """After many appends and removals: the same rows in as few files as they fill."""
    return replace(index, postings=stored(index.postings, "postings", "class_key"), graphs=stored(index.graphs, "gids"))


def remove(index: FragmentIndex, ids: DataFrame) -> FragmentIndex:
    """Without some graphs; vectors that no graph has any more go."""
    postings = index.postings.join(ids, "gid", "left_anti")
    graphs = index.graphs.join(ids, "gid", "left_anti")
    dictionary = stored(index.dictionary.join(postings, ["class_key", "seq_id"], "left_semi"), "dictionary", "class_key")
    return structured(replace(index, dictionary=dictionary, postings=postings, graphs=graphs, n=graphs.count(), size=dictionary.count()))


def stats(index: FragmentIndex) -> DataFrame:
    """Per shape: distinct vectors, postings, occurrences."""
    p = index.postings.groupBy("class_key").agg(F.countDistinct("seq_id").alias("vectors"), F.count("*").alias("postings"), F.sum("n_occ").alias("occurrences"), F.countDistinct("gid").alias("graphs"))
    return p


def build_trie(index: FragmentIndex) -> DataFrame:
    """class_key, depth, node, parent, value, seq_id (of a leaf): label sequences by their common beginnings."""
    key = lambda k: F.xxhash64("class_key", F.array_join(F.slice(F.transform("vec", lambda x: x.cast("string")), F.lit(1), k), "\x1f"), k)
    depth = F.explode(F.sequence(F.lit(1), F.size("vec"))).alias("depth")
    rows = index.dictionary.select("class_key", "seq_id", "vec", depth)
    rows = rows.select("class_key", "depth", key(F.col("depth")).alias("node"), key(F.col("depth") - 1).alias("parent"), F.element_at("vec", F.col("depth")).alias("value"), F.when(F.col("depth") == F.size("vec"), F.col("seq_id")).alias("seq_id"))
    return rows.distinct()


def build_boxes(index: FragmentIndex, page: int = 64) -> tuple[DataFrame, DataFrame]:
    """(vectors with their page, pages with their bounds): tiles by the first value, then by the second."""
    w = Window.partitionBy("class_key")
    n = F.count("*").over(w)
    tiles = F.greatest(F.lit(1), F.ceil(F.sqrt(n / page))).cast("int")
    first = index.dictionary.withColumns({"tiles": tiles, "o": F.row_number().over(w.orderBy(F.col("vec")[0], "seq_id")), "n": n})
    first = first.withColumn("tile", F.floor((F.col("o") - 1) * F.col("tiles") / F.col("n")).cast("int"))
    inner = Window.partitionBy("class_key", "tile")
    placed = first.withColumn("p", F.floor((F.row_number().over(inner.orderBy(F.try_element_at("vec", F.lit(2)), "seq_id")) - 1) / page).cast("int"))
    rows = placed.select("class_key", "seq_id", "vec", F.concat_ws("-", F.col("tile").cast("string"), F.col("p").cast("string")).alias("page_id"))
    each = rows.select("class_key", "page_id", F.posexplode("vec").alias("k", "x")).groupBy("class_key", "page_id", "k").agg(F.min("x").alias("lo"), F.max("x").alias("hi"))
    pages = each.groupBy("class_key", "page_id").agg(F.sort_array(F.collect_list(F.struct("k", "lo", "hi"))).alias("b")).select("class_key", "page_id", F.col("b.lo").alias("lo"), F.col("b.hi").alias("hi"))
    return rows, pages


def build_pivots(index: FragmentIndex, n_pivots: int = 2) -> tuple[DataFrame, dict[str, list[list]]]:
    """(vectors with their distances p0.. to pivots, the pivots per shape): the first and the last vectors in order."""
    if not is_metric(index.distance):
        raise ValueError("pivots need a metric: the triangle inequality fails for these costs")
    ends = index.dictionary.groupBy("class_key").agg(F.min("vec").alias("a"), F.max("vec").alias("b")).collect()
    pivots = {r["class_key"]: [list(r["a"]), list(r["b"])][:n_pivots] for r in ends}
    kind = "double" if index.distance.numeric else "string"
    out = index.dictionary
    for k in range(n_pivots):
        value = F.lit(None).cast("double")
        for key, own in pivots.items():
            p = F.array(*[F.lit(x).cast(kind) for x in own[k]])
            value = F.when(F.col("class_key") == key, index.distance.between(F.col("vec"), p, index.skeletons[key].n_e)).otherwise(value)
        out = out.withColumn(f"p{k}", value)
    return out, pivots
