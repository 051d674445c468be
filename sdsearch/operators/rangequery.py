"""Which indexed vectors, and so which graphs, are within a distance of a query fragment.

A probe is one distinct (shape, vector) of all query fragments; fragments that are alike are asked once. Each way of
answering returns class_key, seq_id, probe, d, and they agree; what differs is how much of the dictionary they look at."""

from __future__ import annotations

import functools

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.store import stored
from .enumerate import Fragment, expand
from .index import SMALL, FragmentIndex, build_boxes, build_pivots, build_trie


def probes(fragments: list[Fragment]) -> dict[tuple[str, tuple], int]:
    """A number for each distinct fragment."""
    return {key: k for k, key in enumerate(sorted({(f.class_key, f.vec) for f in fragments}, key=str))}


def probes_frame(spark: SparkSession, index: FragmentIndex, numbered: dict) -> DataFrame:
    """probe, class_key, qvec: a row for each rearrangement of a probe's vector."""
    kind = "double" if index.distance.numeric else "string"
    rows = [(n, key, list(v)) for (key, vec), n in numbered.items() if key in index.skeletons for v in expand(vec, index.skeletons[key], index.distance)]
    return spark.createDataFrame(rows, f"probe int, class_key string, qvec array<{kind}>")


def distance_of(index: FragmentIndex, keys) -> Column:
    """Distance of vec and qvec; positions of edges and vertices depend on the shape where both are used."""
    d = index.distance
    sizes = {k: index.skeletons[k].n_e for k in keys}
    if not d.use_v or len(set(sizes.values())) <= 1:
        return d.between(F.col("vec"), F.col("qvec"), next(iter(sizes.values()), 0))
    out = F.lit(None).cast("double")
    for n in sorted(set(sizes.values())):
        out = F.when(F.col("class_key").isin([k for k, m in sizes.items() if m == n]), d.between(F.col("vec"), F.col("qvec"), n)).otherwise(out)
    return out


def within(rows: DataFrame, sigma: float) -> DataFrame:
    return rows.where(F.col("d") <= sigma).groupBy("class_key", "seq_id", "probe").agg(F.min("d").alias("d"))


def scan(index: FragmentIndex, numbered: dict, sigma: float) -> DataFrame:
    """Every vector of the shapes asked for. Probes are as many as a query has fragments, so they are broadcast."""
    spark = index.dictionary.sparkSession
    keys = {k for k, _ in numbered if k in index.skeletons}
    asked = F.broadcast(probes_frame(spark, index, numbered))
    rows = index.dictionary.where(F.col("class_key").isin(sorted(keys))).join(asked, "class_key")
    return within(rows.withColumn("d", distance_of(index, keys) if keys else F.lit(0.0)), sigma)


def _local_trie(index: FragmentIndex) -> dict:
    """Per shape the vectors as nested tables by value, ending in names; small (checked), and read once an index."""
    if "local" not in index.tables:
        out: dict = {}
        for r in index.dictionary.collect():
            node = out.setdefault(r["class_key"], {})
            for x in r["vec"][:-1]:
                node = node.setdefault(x, {})
            node[r["vec"][-1]] = r["seq_id"]
        index.tables["local"] = out
    return index.tables["local"]


def _descend(node: dict, asked: tuple, at: int, so_far: float, cost, sigma: float, found: dict) -> None:
    for value, below in node.items():
        total = so_far + cost(value, asked[at], at)
        if total <= sigma:
            if at + 1 < len(asked):
                _descend(below, asked, at + 1, total, cost, sigma, found)
            elif total < found.get(below, float("inf")):
                found[below] = total


def trie(index: FragmentIndex, numbered: dict, sigma: float) -> DataFrame:
    """Down the tree of label sequences; branches that cost more than sigma end.

    A small dictionary is descended by the driver, so that a query starts with the postings; a larger one by joins, a
    level a join, whose smaller side Spark sends out only if it is small."""
    if not any(k in index.skeletons for k, _ in numbered):
        return scan(index, numbered, sigma)
    if index.size <= SMALL:
        spark, d, rows = index.dictionary.sparkSession, index.distance, []
        tree = _local_trie(index)
        for (key, vec), probe in sorted(numbered.items(), key=lambda x: x[1]):
            if key in tree:
                n_e, found = (index.skeletons[key].n_e if d.use_e else 0), {}
                for asked in expand(vec, index.skeletons[key], d):
                    _descend(tree[key], asked, 0, 0.0, lambda x, y, at, n=n_e: d.value(x, y, at >= n), sigma, found)
                rows += [(key, s, probe, x) for s, x in found.items()]
        columns = zip(*rows, strict=True) if rows else ((), (), (), ())
        kinds = (pa.string(), pa.int64(), pa.int32(), pa.float64())
        return spark.createDataFrame(pa.Table.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], ["class_key", "seq_id", "probe", "d"]))
    return trie_joins(index, numbered, sigma)


def trie_joins(index: FragmentIndex, numbered: dict, sigma: float) -> DataFrame:
    """The descent as joins of the stored levels."""
    spark, d = index.dictionary.sparkSession, index.distance
    nodes = index.tables["trie"] if "trie" in index.tables else stored(build_trie(index), "trie", "class_key")
    asked = probes_frame(spark, index, numbered).distinct()
    out = []
    for key, sk in sorted(index.skeletons.items()):
        if not any(k == key for k, _ in numbered):
            continue
        width = (sk.n_e if d.use_e else 0) + (sk.n_v if d.use_v else 0)
        own, state = nodes.where(F.col("class_key") == key), None
        for depth in range(1, width + 1):
            level = own.where(F.col("depth") == depth).select("node", "parent", "value", "seq_id")
            vertex = d.use_v and depth > (sk.n_e if d.use_e else 0)
            if state is None:  # the first level has a node a label, and the probes are as many as a query has fragments
                paired = level.crossJoin(F.broadcast(asked.where(F.col("class_key") == key).select("probe", "qvec"))).withColumn("so_far", F.lit(0.0))
            else:
                paired = level.join(state.withColumnRenamed("node", "parent"), "parent")
            cost = F.col("so_far") + d.cost(F.col("value"), F.col("qvec")[depth - 1], vertex)
            state = paired.withColumn("so_far", cost).where(F.col("so_far") <= sigma)
            if depth < width:
                state = state.select("node", "probe", "qvec", "so_far")
        out.append(state.select(F.lit(key).alias("class_key"), "seq_id", "probe", F.col("so_far").alias("d")))
    return within(functools.reduce(DataFrame.unionByName, out), sigma)


def boxes(index: FragmentIndex, numbered: dict, sigma: float) -> DataFrame:
    """Only vectors of pages whose bounds come within sigma."""
    if not index.distance.numeric:
        raise ValueError("boxes hold weights")
    spark = index.dictionary.sparkSession
    rows, pages = index.tables.get("boxes") or build_boxes(index)
    keys = {k for k, _ in numbered if k in index.skeletons}
    asked = F.broadcast(probes_frame(spark, index, numbered))
    gap = F.aggregate(F.zip_with(F.arrays_zip("lo", "hi"), "qvec", lambda b, q: F.greatest(b["lo"] - q, q - b["hi"], F.lit(0.0))), F.lit(0.0), lambda s, x: s + x)
    near = pages.join(asked, "class_key").where(gap * F.lit(index.distance.scale) <= sigma).select("class_key", "page_id", "probe", "qvec")
    hit = rows.join(near, ["class_key", "page_id"])
    return within(hit.withColumn("d", distance_of(index, keys) if keys else F.lit(0.0)), sigma)


def pivots(index: FragmentIndex, numbered: dict, sigma: float) -> DataFrame:
    """Only vectors whose distances to the pivots are within sigma of the query's."""
    spark, d = index.dictionary.sparkSession, index.distance
    rows, chosen = index.tables.get("pivots") or build_pivots(index)
    kind = "double" if d.numeric else "string"
    n = len(next(iter(chosen.values()), []))
    value = lambda a, b, sk: sum(d.value(x, y, i >= (sk.n_e if d.use_e else 0)) for i, (x, y) in enumerate(zip(a, b, strict=True)))
    asked = [(p, key, list(v), *(value(v, chosen[key][k], index.skeletons[key]) for k in range(n))) for (key, vec), p in numbered.items() if key in chosen for v in expand(vec, index.skeletons[key], d)]
    if not asked:
        return scan(index, numbered, sigma)
    q = F.broadcast(spark.createDataFrame(asked, f"probe int, class_key string, qvec array<{kind}>" + "".join(f", q{k} double" for k in range(n))))
    slack = sigma + 1e-9
    on = rows["class_key"] == q["class_key"]
    for k in range(n):
        on &= rows[f"p{k}"].between(q[f"q{k}"] - slack, q[f"q{k}"] + slack)
    hit = rows.join(q, on).drop(q["class_key"])
    return within(hit.withColumn("d", distance_of(index, {a[1] for a in asked})), sigma)


def pieces(index: FragmentIndex, numbered: dict, sigma: float) -> DataFrame:
    """Of vectors cut into more pieces than unit costs fit in sigma, one piece is equal: an equi-join finds candidates."""
    d = index.distance
    if d.numeric or d.score_e or d.score_v or d.scale != 1.0:
        raise ValueError("pieces need unit costs")
    spark, out = index.dictionary.sparkSession, []
    for key, sk in sorted(index.skeletons.items()):
        own = {k: n for k, n in numbered.items() if k[0] == key}
        width = (sk.n_e if d.use_e else 0) + (sk.n_v if d.use_v else 0)
        if not own:
            continue
        count = int(sigma) + 1
        rows, asked = index.dictionary.where(F.col("class_key") == key), probes_frame(spark, index, own)
        if count > width:  # every vector is within sigma
            out.append(rows.join(F.broadcast(asked), "class_key").withColumn("d", d.between(F.col("vec"), F.col("qvec"), sk.n_e)).select("class_key", "seq_id", "probe", "d"))
            continue
        cuts = [width * k // count for k in range(count + 1)]
        cut = lambda c, cuts=tuple(cuts): F.array(*[F.array_join(F.slice(c, a + 1, b - a), "\x1f") for a, b in zip(cuts, cuts[1:], strict=False)])
        left = rows.select("seq_id", "vec", F.posexplode(cut("vec")).alias("k", "piece"))
        right = asked.select("probe", "qvec", F.posexplode(cut("qvec")).alias("k", "piece"))
        near = left.join(F.broadcast(right), ["k", "piece"]).select("seq_id", "vec", "probe", "qvec").distinct()
        out.append(near.select(F.lit(key).alias("class_key"), "seq_id", "probe", d.between(F.col("vec"), F.col("qvec"), sk.n_e).alias("d")))
    return within(functools.reduce(DataFrame.unionByName, out), sigma) if out else scan(index, numbered, sigma)


KINDS = {"scan": scan, "trie": trie, "trie_joins": trie_joins, "boxes": boxes, "pivots": pivots, "pieces": pieces}


def answer(index: FragmentIndex, numbered: dict, sigma: float, kind: str | None = None) -> DataFrame:
    return KINDS[kind or index.kind](index, numbered, sigma)


def per_graph(index: FragmentIndex, hits: DataFrame, keys: set[str] | None = None) -> DataFrame:
    """probe, gid, d: the least distance of a probe to a graph, for graphs within reach."""
    # postings are the large side, of which only the asked shapes' parts are read
    joined = index.postings.where(F.col("class_key").isin(sorted(index.skeletons if keys is None else keys))).join(hits, ["class_key", "seq_id"])
    return joined.groupBy("probe", "gid").agg(F.min("d").alias("d"))


def fragment_distance(index: FragmentIndex, numbered: dict, sigma: float, kind: str | None = None) -> DataFrame:
    return per_graph(index, answer(index, numbered, sigma, kind), {k for k, _ in numbered})
