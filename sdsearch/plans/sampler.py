"""Query sets: connected subgraphs of database graphs with an exact number of edges, the same on every run."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import functions as F

from ..operators.enumerate import Query, make_query
from ..sources.graphdb import GraphDb, pack


def _order(*key) -> int:
    return int.from_bytes(hashlib.blake2b("|".join(map(str, key)).encode(), digest_size=8).digest(), "big")


def grow(es: list[tuple], m: int, key) -> list[int] | None:
    """m connected edges (numbers into the list), grown from a hash-chosen one by hash-chosen neighbours."""
    at: dict = {}
    for k, e in enumerate(es):
        for v in e[:2]:
            at.setdefault(v, set()).add(k)
    for start in sorted(range(len(es)), key=lambda k: _order(key, k))[:5]:
        got, edge = {start}, set().union(*(at[v] for v in es[start][:2])) - {start}
        while len(got) < m and edge:
            k = min(edge, key=lambda k: _order(key, len(got), k))
            got.add(k)
            edge = (edge | at[es[k][0]] | at[es[k][1]]) - got
        if len(got) == m:
            return sorted(got)
    return None


def sample(db: GraphDb, edges: int, count: int, seed: int = 42, min_rare: int = 0, rare: tuple[str, ...] = ("b", "c"), with_vertices: bool = False) -> list[Query]:
    """count queries of `edges` edges, each from another graph; min_rare: at least so many edges with rare labels.

    Only the graphs of lowest hash among those large enough are looked at, four times as many as asked for (thirty
    times with min_rare); a database with too few gives fewer queries."""
    want = count * (30 if min_rare else 4)
    sizes = (db.edges.groupBy("gid").agg(F.count("*").alias("n")) if db.graphs is None else db.graphs.select("gid", F.col("n_e").alias("n"))).where(F.col("n") >= edges)
    chosen = sizes.select("gid", F.xxhash64("gid", F.lit(seed)).alias("h")).orderBy("h", "gid").limit(want)
    rows = pack(db.keep(chosen.select("gid"))).join(chosen, "gid").select("gid", "h", "vs", "es")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            out = []
            for gid, h, vs, es in zip(b["gid"], b["h"], b["vs"], b["es"], strict=True):
                listed = [(int(e["src"]), int(e["dst"]), e["elabel"], float(e["eweight"])) for e in es]
                got = grow(listed, edges, f"{seed}/{gid}")
                if got and sum(listed[k][2] in rare for k in got) >= min_rare:
                    used = {v for k in got for v in listed[k][:2]}
                    out.append((h, gid, [list(map(str, listed[k][:3])) + [repr(listed[k][3])] for k in got], [[str(v["vid"]), v["vlabel"], repr(float(v["vweight"]))] for v in vs if int(v["vid"]) in used]))
            yield pd.DataFrame(out, columns=["h", "gid", "es", "vs"])

    found = rows.mapInPandas(run, "h long, gid long, es array<array<string>>, vs array<array<string>>").orderBy("h", "gid").limit(count).collect()
    return [make_query(n, [(int(a), int(b), x, float(w)) for a, b, x, w in r["es"]], {int(v): (x, float(w)) for v, x, w in r["vs"]}) for n, r in enumerate(found)]


def whole_graphs(db: GraphDb, gids: list[int] | None = None) -> list[Query]:
    """Graphs themselves as queries, all of them or some."""
    rows = pack(db if gids is None else db.where(F.col("gid").isin(gids))).orderBy("gid").collect()
    return [make_query(r["gid"], [(e["src"], e["dst"], e["elabel"], e["eweight"]) for e in r["es"]], {v["vid"]: (v["vlabel"], v["vweight"]) for v in r["vs"]}) for r in rows if r["es"]]
