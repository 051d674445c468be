"""Functions for SQL: distances as plain expressions, and table functions for what Spark has no operator for."""

from __future__ import annotations

import re

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import DoubleType, StringType

from . import skeleton as S
from .html import tag_tree


@pandas_udf(StringType())
def class_key(edges: pd.Series) -> pd.Series:
    """Canonical code of arrays of struct(a, b)."""
    return edges.map(lambda es: S.code_matrix([(int(e["a"]), int(e["b"])) for e in es]) if es is not None and len(es) else None)


@pandas_udf(DoubleType())
def bound_sum(d: pd.Series, inside: pd.Series) -> float:
    """Sum of d over the rows inside a partition: an aggregate."""
    return float(d[inside.astype(bool)].sum())


@udtf(returnType="class_key: string, eset: string")
class Fragments:
    """Connected edge sets of a graph given as 'a-b,a-b,...', up to a size."""

    def eval(self, edges: str, max_edges: int):
        from ..operators.enumerate import connected_edge_sets

        ends = [tuple(map(int, e.split("-"))) for e in edges.split(",")] if edges else []
        for s in connected_edge_sets(ends, max_edges):
            yield S.code_matrix([ends[k] for k in s]), ",".join(map(str, s))


@udtf(returnType="cost: double, image: string")
class Superpositions:
    """The best image of a query in a graph, both as 'a-b-label,...', if it costs at most sigma."""

    def eval(self, query: str, graph: str, sigma: float):
        from ..operators.enumerate import make_query
        from ..operators.verify import Graph, best_image
        from .distance import mutation

        read = lambda text: [(int(a), int(b), x) for a, b, x in (e.split("-") for e in text.split(","))]
        es = read(graph)
        g = Graph.of([{"vid": v, "vlabel": "?", "vweight": 0.0} for v in sorted({v for a, b, _ in es for v in (a, b)})], [{"src": a, "dst": b, "elabel": x, "eweight": 0.0} for a, b, x in es])
        best, image, _ = best_image(make_query(0, read(query)), g, mutation(), float(sigma))
        if image is not None:
            yield float(best), ",".join(f"{a}>{b}" for a, b in sorted(image.items()))


@udtf(returnType="node: int, tag: string, parent: int, parent_tag: string, depth: int")
class DomEdges:
    def eval(self, html: str):
        yield from tag_tree(html)


@udtf(returnType="a: string, b: string")
class WordEdges:
    """Neighbouring different words of a text's first n."""

    def eval(self, text: str, n: int):
        words = re.findall("[a-z]+", (text or "").lower())[:n]
        for a, b in zip(words, words[1:], strict=False):
            if a != b:
                yield min(a, b), max(a, b)


def register(spark: SparkSession) -> None:
    """Makes all of them callable from SQL. The distances are SQL functions, so no Python runs for them."""
    spark.sql("""CREATE OR REPLACE TEMPORARY FUNCTION sd_mutation(a ARRAY<STRING>, b ARRAY<STRING>) RETURNS DOUBLE
                 RETURN aggregate(zip_with(a, b, (x, y) -> IF(x <=> y, 0D, 1D)), 0D, (s, x) -> s + x)""")
    spark.sql("""CREATE OR REPLACE TEMPORARY FUNCTION sd_linear(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS DOUBLE
                 RETURN aggregate(zip_with(a, b, (x, y) -> abs(x - y)), 0D, (s, x) -> s + x)""")
    spark.udf.register("sd_class_key", class_key)
    spark.udf.register("sd_lower_bound", bound_sum)
    for name, kind in (("sd_fragments", Fragments), ("sd_superpositions", Superpositions), ("sd_dom_edges", DomEdges), ("sd_word_edges", WordEdges)):
        spark.udtf.register(name, kind)


def mutation_columns(a, b):
    """The same as sd_mutation for columns."""
    return F.aggregate(F.zip_with(a, b, lambda x, y: F.when(x.eqNullSafe(y), F.lit(0.0)).otherwise(F.lit(1.0))), F.lit(0.0), lambda s, x: s + x)
