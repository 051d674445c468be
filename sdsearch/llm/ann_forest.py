"""Approximate nearest neighbours by a forest of hash-prefix trees.

Each tree gives a vector a long string of bits, the signs of its products with random directions; the tree is the
sorted array of these strings. A query descends in every tree to the longest prefix that strings there share with it,
and then ascends in all trees at once, a bit at a time, each step taking in all rows that share the shorter prefix.

How far it ascends follows from what it has found. Two vectors at an angle t share a prefix of x bits with probability
(1 - t/pi)**x, so a row that is better than a query's k-th best so far, being at a smaller angle, hides from all trees
at length x with probability (1 - (1 - t/pi)**x)**trees at most; the ascent ends where that falls below MISS. Queries
with near neighbours stop at long prefixes and few candidates, whatever the number of rows; queries without (vectors
that have no structure) ascend to short prefixes that many rows share, which is what a recall of 0.9 costs there.

A first pass ascends to a few candidates only, in every shard; the k-th best of all shards' finds then tells each
shard how far its second ascent must go, tree after tree. Better rows than the k-th hide less often, so that recall is
well above 1 - MISS. Candidates are ranked by their inner product in double precision.

For largest inner products, each vector gets a further component that brings all to one norm (of the longest vector),
and a query gets zero there; then the angle orders as the inner product does.

Rows are dealt into shards of about SHARD rows, and a forest stands in the memory of the task that holds a shard.
Queries come in blocks of BLOCK rows, which bounds what is sent to tasks; every shard answers a block with its k best,
and these meet by query. Every row is indexed, no candidate list is cut, and a lost task only rebuilds its forest.

Defined results: null, zero, empty or non-finite vectors take no part; vectors shorter than the longest count as
having zeros after their end. Rows that repeat an id are rows of their own: each is a candidate of the others, and
each asks for itself if its id is among the queries (its results carry the id). A null id never asks, and as a
candidate it counts as larger than any. With fewer other rows than k all are returned; equal scores go by smaller id;
an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import Store

#: Trees, bits of a string (of at most 64), and the probability of missing a neighbour up to which an ascent ends.
TREES, BITS, MISS = 128, 64, 0.08
#: Rows, in multiples of k and beyond one a tree, over all trees of a shard, at which the first ascent ends.
FIRST = 8
#: Rows of a shard and queries of a block.
SHARD, BLOCK = 1 << 14, 1 << 14
_NO_ID = np.iinfo(np.int64).max
#: The first d of 64 bits, by d.
_MASKS = np.array([~((1 << (64 - d)) - 1) & ((1 << 64) - 1) for d in range(65)], np.uint64)


def directions(trees: int, bits: int, width: int, seed: int = 17) -> np.ndarray:
    return np.random.default_rng(seed).standard_normal((width, trees * bits)).astype(np.float32)


def strings(vectors: np.ndarray, way: np.ndarray, trees: int, bits: int) -> np.ndarray:
    """A row a tree: the vectors' bit strings as numbers of 64 bits, the first bit highest."""
    out = np.empty((trees, len(vectors)), np.uint64)
    for at in range(0, len(vectors), 2048):
        signs = (vectors[at : at + 2048].astype(np.float32) @ way > 0).reshape(-1, trees, bits)
        full = np.zeros((*signs.shape[:2], 64), bool)
        full[..., :bits] = signs
        out[:, at : at + 2048] = np.packbits(full, axis=-1).view(">u8")[..., 0].T
    return out


def depths_for(cosine: np.ndarray, trees: int, bits: int, miss: float) -> np.ndarray:
    """For each tree and query, the longest prefixes at which rows of at least this cosine hide from all trees with
    probability miss at most: of one length in some trees, the first, and a bit longer in the others."""
    share = 1 - np.arccos(np.clip(cosine, -1.0, 1.0)) / np.pi
    with np.errstate(divide="ignore", invalid="ignore"):
        depth = np.log(1 - miss ** (1 / trees)) / np.log(share)
        depth = np.clip(np.nan_to_num(np.floor(depth), nan=bits, posinf=bits, neginf=0), 0, bits).astype(np.int64)
        here, there = np.log1p(-(share**depth)), np.log1p(-(share ** (depth + 1)))
        first = np.ceil((np.log(miss) - trees * there) / (here - there))
    first = np.clip(np.nan_to_num(first, nan=trees, posinf=trees, neginf=trees), 0, trees)
    return np.where(np.arange(trees)[:, None] < first, depth, np.minimum(depth + 1, bits))


class Forest:
    """The trees over one shard's rows."""

    def __init__(self, rows: np.ndarray, ids: np.ndarray, vectors: np.ndarray, longest: float, trees: int = TREES, bits: int = BITS):
        self.rows, self.ids, self.vectors, self.trees, self.bits, self.longest = rows, ids, vectors, trees, bits, longest
        self.way = directions(trees, bits, vectors.shape[1] + 1)
        scaled = vectors / longest
        rest = np.sqrt(np.maximum(0.0, 1 - (scaled * scaled).sum(axis=1)))
        found = strings(np.concatenate((scaled, rest[:, None]), axis=1), self.way, trees, bits)
        self.order = np.argsort(found, axis=1, kind="stable").astype(np.int32)
        self.sorted = np.take_along_axis(found, self.order, 1)
        self.rough = vectors.astype(np.float32)

    def asked(self, queries: np.ndarray) -> np.ndarray:
        return strings(np.concatenate((queries, np.zeros((len(queries), 1))), axis=1), self.way, self.trees, self.bits)

    def descend(self, found: np.ndarray) -> np.ndarray:
        """The longest prefix that each query shares with a row of any tree."""
        out = np.zeros(found.shape[1], np.int64)
        for tree, own in zip(self.sorted, found, strict=True):
            at = np.searchsorted(tree, own)
            for beside in (np.clip(at - 1, 0, len(tree) - 1), np.clip(at, 0, len(tree) - 1)):
                differ = tree[beside] ^ own
                # the exponent of a float tells the highest set bit, at most one too high: a longer prefix is not claimed
                shared = np.where(differ == 0, 64, 63 - np.frexp(differ.astype(np.float64))[1] + 1)
                np.maximum(out, np.minimum(shared, self.bits), out=out)
        return out

    def ranges(self, found: np.ndarray, depth: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """For each tree and query, where the rows that share a prefix of a length (by query, or by tree and query) lie."""
        masks = np.broadcast_to(_MASKS[depth], found.shape)
        low, high = np.empty(found.shape, np.int64), np.empty(found.shape, np.int64)
        for t, (tree, own, mask) in enumerate(zip(self.sorted, found, masks, strict=True)):
            low[t] = np.searchsorted(tree, own & mask, "left")
            high[t] = np.searchsorted(tree, own | ~mask, "right")
        return low, high

    def gather(self, low: np.ndarray, high: np.ndarray) -> np.ndarray:
        """The distinct rows of one query's ranges."""
        sizes = high - low
        if sizes.sum() < len(self.rows) >> 4:
            return np.unique(np.concatenate([self.order[t, low[t] : high[t]] for t in np.flatnonzero(sizes)])) if sizes.any() else np.zeros(0, np.int64)
        seen = np.zeros(len(self.rows), bool)
        for t in np.flatnonzero(sizes):
            seen[self.order[t, low[t] : high[t]]] = True
        return np.flatnonzero(seen)

    def ascend(self, found: np.ndarray, want: int) -> np.ndarray:
        """How long the prefixes are by which each query's ranges hold `want` rows, all trees stepping up together."""
        depth = self.descend(found)
        left = np.flatnonzero(depth > 0)
        while len(left):
            low, high = self.ranges(found[:, left], depth[left])
            left = left[(high - low).sum(axis=0) < want]
            depth[left] -= 1
            left = left[depth[left] > 0]
        return depth

    def best(self, rows: np.ndarray, own: int, query: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
        """The k best of some rows. Single precision sieves with room for its error; double precision ranks."""
        rough = self.rough[rows] @ query.astype(np.float32)
        if len(rows) > k + 1:
            least = np.partition(rough, len(rows) - k - 1)[len(rows) - k - 1]
            rows = rows[rough >= least - 1e-4 * float(np.sqrt(query @ query)) * self.longest]
        rows = rows[self.rows[rows] != own]
        score = (self.vectors[rows] * query).sum(axis=1)
        top = np.lexsort((self.rows[rows], self.ids[rows], -score))[:k]
        return rows[top], score[top]

    def search(self, asking: np.ndarray, queries: np.ndarray, k: int, least: np.ndarray | None, miss: float) -> Iterator[tuple[int, np.ndarray, np.ndarray, int]]:
        """(number of the query, rows, scores, candidates looked at) of each query's k best.

        least: scores that only better rows are wanted for; without them the ascent ends at FIRST k rows over all trees, copies
        not counted but for one a tree."""
        found = self.asked(queries)
        if least is None:
            depth = self.ascend(found, FIRST * k + self.trees)
        else:
            norms = np.sqrt((queries * queries).sum(axis=1))
            depth = depths_for(least / (norms * self.longest), self.trees, self.bits, miss)
        low, high = self.ranges(found, depth)
        for j in range(len(queries)):
            rows = self.gather(low[:, j], high[:, j])
            yield j, *self.best(rows, int(asking[j]), queries[j], k), len(rows)


def usable(vectors: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """row, vec_id, v (doubles): the rows that take part, numbered."""
    rows = vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vector_col).cast("array<double>").alias("v")).where("v is not null and size(v) > 0")
    rows = rows.where("forall(v, x -> x is not null and not isnan(x) and abs(x) < double('infinity')) and exists(v, x -> x <> 0)")
    return rows.select(F.monotonically_increasing_id().alias("row"), "vec_id", "v")


def _matrix(column: pa.ChunkedArray | pa.Array, width: int) -> np.ndarray:
    """Vectors as rows, shorter ones with zeros after their end."""
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    sizes = np.diff(column.offsets.to_numpy())
    flat = column.flatten().to_numpy(zero_copy_only=False)
    if (sizes == width).all():
        return flat.reshape(-1, width)
    out = np.zeros((len(sizes), width))
    out[np.arange(width) < sizes[:, None]] = flat
    return out


_FOUND = "asking long, query_id long, vec_id long, row long, score double, looked long"


def _answers(dealt: DataFrame, block: tuple, longest: float, k: int, trees: int, miss: float) -> DataFrame:
    """The k best of each shard for each query of a block, with the number of candidates looked at."""
    sent = dealt.sparkSession.sparkContext.broadcast(block)

    def one(held: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        asking, qids, queries, least = sent.value
        whole = pa.Table.from_batches(held)
        ids = whole["vec_id"].combine_chunks().fill_null(_NO_ID).to_numpy(zero_copy_only=False)
        forest = Forest(whole["row"].to_numpy(), ids, _matrix(whole["v"], queries.shape[1]), longest, trees)
        for at in range(0, len(asking), 1024):
            part = slice(at, at + 1024)
            got = [(j + at, forest.rows[r], forest.ids[r], s, n) for j, r, s, n in forest.search(asking[part], queries[part], k, None if least is None else least[part], miss)]
            which = np.repeat([j for j, *_ in got], [len(r) for _, r, *_ in got]).astype(np.int64)
            found = np.concatenate([i for _, _, i, _, _ in got])
            looked = np.repeat([n for *_, n in got], [len(r) for _, r, *_ in got])
            yield pa.RecordBatch.from_arrays(
                [pa.array(asking[which]), pa.array(qids[which]), pa.array(found, mask=found == _NO_ID), pa.array(np.concatenate([r for _, r, *_ in got])), pa.array(np.concatenate([s for *_, s, _ in got])), pa.array(looked, pa.int64())],
                ["asking", "query_id", "vec_id", "row", "score", "looked"],
            )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0
        for batch in batches:
            if batch.num_rows:
                held.append(batch)
                n += batch.num_rows
            if n >= SHARD:
                yield from one(held)
                held, n = [], 0
        if held:
            yield from one(held)

    return dealt.mapInArrow(run, _FOUND)


def _best_of(found: DataFrame, k: int) -> DataFrame:
    order = Window.partitionBy("asking").orderBy(F.desc("score"), F.asc_nulls_last("vec_id"), "row")
    return found.withColumn("rank", F.row_number().over(order).cast("int")).where(F.col("rank") <= k)


def search(vectors: DataFrame, queries, k: int = 20, id_col: str = "vec_id", vector_col: str = "embedding", trees: int = TREES, miss: float = MISS) -> tuple[DataFrame, DataFrame] | None:
    """(query_id, rank, vec_id, score; query_id, looked: the rows looked at) or None if nothing is asked."""
    spark = vectors.sparkSession
    store = Store(spark, "forest")
    rows = store.put("rows", usable(vectors, id_col, vector_col))
    norm = F.max(F.expr("sqrt(aggregate(v, 0d, (s, x) -> s + x * x))"))
    about = rows.agg(F.count("*").alias("n"), F.max(F.size("v")).alias("width"), norm.alias("longest"), F.count(F.when(F.expr(queries), 1)).alias("asked")).head()
    if not about["asked"]:
        return None
    shards = max(-(-about["n"] // SHARD), min(8, -(-about["n"] // 2048)))
    dealt = store.put("dealt", rows.repartition(shards, F.xxhash64("row")))
    blocks, best, looked = -(-about["asked"] // BLOCK), [], []
    for b in range(blocks):
        asked = rows.where(queries).where(F.pmod(F.xxhash64("row"), F.lit(blocks)) == b).orderBy("row").toArrow()
        if not asked.num_rows:
            continue
        block = (asked["row"].to_numpy(), asked["vec_id"].to_numpy(), _matrix(asked["v"], about["width"]))
        first = store.put(f"first{b}", _answers(dealt, (*block, None), about["longest"], k, trees, miss))
        # the k-th best of all shards is what a row must beat; with fewer finds any row is wanted
        least = {r["asking"]: r["score"] for r in _best_of(first, k).where(F.col("rank") == k).select("asking", "score").collect()}
        wanted = np.array([least.get(a, -np.inf) for a in block[0].tolist()])
        second = store.put(f"second{b}", _answers(dealt, (*block, wanted), about["longest"], k, trees, miss))
        both = first.unionByName(second)
        best.append(_best_of(both.select("asking", "query_id", "vec_id", "row", "score").distinct(), k))
        looked.append(second.select("asking", "query_id", "looked", F.spark_partition_id().alias("p")).distinct())
    ranked, counts = best[0], looked[0]
    for more, n in zip(best[1:], looked[1:], strict=True):
        ranked, counts = ranked.unionByName(more), counts.unionByName(n)
    return ranked.select("query_id", "rank", "vec_id", "score"), counts.groupBy("query_id").agg(F.sum("looked").alias("looked"))


def nearest(vectors: DataFrame, queries, k: int = 20, id_col: str = "vec_id", vector_col: str = "embedding", trees: int = TREES, miss: float = MISS) -> DataFrame:
    """query_id, rank, vec_id, score. queries: a condition on vec_id that picks the query rows."""
    found = search(vectors, queries, k, id_col, vector_col, trees, miss)
    return vectors.sparkSession.createDataFrame([], "query_id long, rank int, vec_id long, score double") if found is None else found[0]
