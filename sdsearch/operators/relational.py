"""Relational operators around the searches, as small functions over DataFrames."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Bytes under which a side may be broadcast.
BROADCAST_BYTES = 64 << 20


def project(df: DataFrame, exprs: list[str]) -> DataFrame:
    return df.selectExpr(*exprs)


def where(df: DataFrame, condition: str | Column) -> DataFrame:
    return df.where(condition)


def small(df: DataFrame, limit: int = BROADCAST_BYTES) -> bool:
    """Whether the optimizer's estimate of a side allows a broadcast."""
    size = df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()
    return int(size if isinstance(size, int) else size.toString()) <= limit


def join_broadcast(a: DataFrame, b: DataFrame, on, how: str = "inner") -> DataFrame:
    """b is broadcast if its estimated size allows; otherwise Spark joins as it sees fit."""
    return a.join(F.broadcast(b) if small(b) else b, on, how)


def join_merge(a: DataFrame, b: DataFrame, on, how: str = "inner") -> DataFrame:
    return a.join(b.hint("merge"), on, how)


def join_shuffle_hash(a: DataFrame, b: DataFrame, on, how: str = "inner") -> DataFrame:
    return a.join(b.hint("shuffle_hash"), on, how)


def join_theta(a: DataFrame, b: DataFrame, condition: Column) -> DataFrame:
    """Any condition: a nested loop over a against a small b; a large b is refused."""
    if not small(b):
        raise ValueError("a theta join needs one small side; give join_range an equality to start from")
    return a.join(F.broadcast(b), condition)


def join_range(a: DataFrame, b: DataFrame, value: str, low: str, high: str, width: float | None = None) -> DataFrame:
    """Rows of a whose value lies in [low, high] of b; with a width, by equality of bins that b's interval covers."""
    within = F.col(value).between(F.col(low), F.col(high))
    if width is None:
        return a.join(b, within)
    bins = F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))).alias("bin")
    return a.withColumn("bin", F.floor(F.col(value) / width)).join(b.select("*", bins), "bin").where(within).drop("bin")


def join_interval(a: DataFrame, b: DataFrame, key: str, ta: str, tb: str, seconds: int) -> DataFrame:
    """Pairs of one key whose second time is later by at most so many seconds: by time buckets as wide as the gap."""
    second = lambda c: F.unix_micros(F.col(c).cast("timestamp"))
    gap = seconds * 1_000_000
    left = a.withColumn("bucket", F.explode(F.array(F.floor(second(ta) / gap), F.floor(second(ta) / gap) + 1)))
    right = b.withColumn("bucket", F.floor(second(tb) / gap))
    late = second(tb) - second(ta)
    return left.join(right, [key, "bucket"]).where((late >= 0) & (late <= gap)).drop("bucket")


def join_asof(a: DataFrame, b: DataFrame, key: str, ta: str, tb: str, value: str) -> DataFrame:
    """a with the value of b's last row of the same key that is strictly earlier: one window over the union."""
    names = a.columns
    left = a.select("*", F.col(ta).alias("_t"), F.lit(None).cast(b.schema[value].dataType).alias("_v"), F.lit(0).alias("_side"))
    right = b.select(F.col(key), F.col(tb).alias("_t"), F.col(value).alias("_v"), F.lit(1).alias("_side"))
    w = Window.partitionBy(key).orderBy("_t", "_side").rowsBetween(Window.unboundedPreceding, 0)
    both = left.unionByName(right, allowMissingColumns=True).withColumn("_last", F.last("_v", ignorenulls=True).over(w))
    return both.where("_side = 0").select(*names, F.col("_last").alias(value))


def keep_ids(df: DataFrame, ids: DataFrame, on="gid") -> DataFrame:
    return df.join(ids, on, "left_semi")


def drop_ids(df: DataFrame, ids: DataFrame, on="gid") -> DataFrame:
    return df.join(ids, on, "left_anti")


def join_outer(a: DataFrame, b: DataFrame, on, how: str = "left") -> DataFrame:
    return a.join(b, on, how)


def adjacent_edges(edges: DataFrame) -> DataFrame:
    """gid, mid, a, b (a < b): paths of two edges."""
    from ..sources.graphdb import symmetric

    sym = symmetric(edges)
    one, two = sym.select("gid", F.col("u").alias("mid"), F.col("v").alias("a")), sym.select("gid", F.col("u").alias("mid"), F.col("v").alias("b"))
    return one.join(two, ["gid", "mid"]).where("a < b")


def explode_edges(graphs: DataFrame) -> DataFrame:
    return graphs.select("gid", F.inline("es"))


def agg_min(df: DataFrame, keys: list[str], value: str, name: str = "least") -> DataFrame:
    return df.groupBy(*keys).agg(F.min(value).alias(name))


def pack_sorted(edges: DataFrame) -> DataFrame:
    """gid, listed: edges in order as one string."""
    one = F.concat_ws("-", F.col("src").cast("string"), F.col("dst").cast("string"), "elabel")
    return edges.groupBy("gid").agg(F.sort_array(F.collect_list(F.struct("src", "dst", one.alias("t")))).alias("l")).select("gid", F.array_join("l.t", ",").alias("listed"))


def support(df: DataFrame, keys: list[str], what: str) -> DataFrame:
    return df.groupBy(*keys).agg(F.countDistinct(what).alias("support"))


def support_approx(df: DataFrame, keys: list[str], what: str, error: float = 0.02) -> DataFrame:
    return df.groupBy(*keys).agg(F.approx_count_distinct(what, error).alias("support"))


def agg_if(df: DataFrame, keys: list[str], condition: str, value: str) -> DataFrame:
    return df.groupBy(*keys).agg(F.sum(F.when(F.expr(condition), F.col(value))).alias("sum_if"), F.count(F.when(F.expr(condition), 1)).alias("count_if"))


def best_image(df: DataFrame, keys: list[str], what: str, by: str) -> DataFrame:
    """The row with the least and the greatest value; `by` must order rows strictly for a fixed result."""
    return df.groupBy(*keys).agg(F.min_by(what, by).alias("least_at"), F.max_by(what, by).alias("greatest_at"))


def dist_profile(df: DataFrame, keys: list[str], value: str) -> DataFrame:
    return df.groupBy(*keys).agg(F.percentile(value, 0.5).alias("median"), F.round(F.stddev_samp(value), 6).alias("deviation"), F.round(F.avg(value), 6).alias("mean"))


def report_rollup(df: DataFrame, keys: list[str]) -> DataFrame:
    return df.rollup(*keys).agg(F.count("*").alias("n"))


def report_cube(df: DataFrame, keys: list[str]) -> DataFrame:
    return df.cube(*keys).agg(F.count("*").alias("n"))


def report_sets(df: DataFrame, sets: list[list[str]]) -> DataFrame:
    keys = sorted({k for s in sets for k in s})
    return df.groupingSets([[F.col(k) for k in s] for s in sets], *keys).agg(F.count("*").alias("n"), F.grouping_id().cast("bigint").alias("level"))


def pivot(df: DataFrame, keys: list[str], column: str, values: list, what: Column) -> DataFrame:
    return df.groupBy(*keys).pivot(column, values).agg(what)


def unpivot(df: DataFrame, keys: list[str], columns: list[str], name: str, value: str) -> DataFrame:
    return df.unpivot(keys, columns, name, value)


def bucket_groups(df: DataFrame, value: str, bounds: list[float], name: str = "bucket") -> DataFrame:
    out = F.lit(len(bounds))
    for k in range(len(bounds) - 1, -1, -1):
        out = F.when(F.col(value) <= bounds[k], k).otherwise(out)
    return df.withColumn(name, out)


def ranked(df: DataFrame, keys: list[str], order: list) -> DataFrame:
    w = Window.partitionBy(*keys).orderBy(*order)
    return df.withColumns({"rn": F.row_number().over(w), "rk": F.rank().over(w), "dr": F.dense_rank().over(w), "pr": F.round(F.percent_rank().over(w), 6)})


def pack_pages(df: DataFrame, keys: list[str], order: list, pages: int) -> DataFrame:
    return df.withColumn("page", F.ntile(pages).over(Window.partitionBy(*keys).orderBy(*order)))


def transitions(df: DataFrame, key: str, order: list, value: str) -> DataFrame:
    w = Window.partitionBy(key).orderBy(*order)
    return df.withColumns({"previous": F.lag(value).over(w), "next": F.lead(value).over(w)})


def running(df: DataFrame, key: str, order: list, value: Column, name: str = "so_far") -> DataFrame:
    return df.withColumn(name, F.sum(value).over(Window.partitionBy(key).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)))


def rolling(df: DataFrame, key: str, seconds: Column, width: int, name: str = "recent") -> DataFrame:
    """Rows of the same key in the last `width` seconds, this one included."""
    return df.withColumn(name, F.count("*").over(Window.partitionBy(key).orderBy(seconds).rangeBetween(-width, 0)))


def first_last(df: DataFrame, key: str, order: list, value: str) -> DataFrame:
    w = Window.partitionBy(key).orderBy(*order).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return df.select(key, F.first(value).over(w).alias("first_value"), F.last(value).over(w).alias("last_value")).distinct()


def top(df: DataFrame, order: list, k: int) -> DataFrame:
    return df.orderBy(*order).limit(k)


def knn_edges(df: DataFrame, keys: list[str], order: list, k: int) -> DataFrame:
    return df.withColumn("o", F.row_number().over(Window.partitionBy(*keys).orderBy(*order))).where(F.col("o") <= k).drop("o")


def page(df: DataFrame, order: list, skip: int, size: int) -> DataFrame:
    return df.orderBy(*order).offset(skip).limit(size)


def union_dbs(a: DataFrame, b: DataFrame, distinct: bool = False) -> DataFrame:
    both = a.unionByName(b)
    return both.distinct() if distinct else both


def intersect_ids(a: DataFrame, b: DataFrame, every: bool = False) -> DataFrame:
    return a.intersectAll(b) if every else a.intersect(b)


def except_ids(a: DataFrame, b: DataFrame, every: bool = False) -> DataFrame:
    return a.exceptAll(b) if every else a.subtract(b)


def dedupe_edges(df: DataFrame, keys: list[str]) -> DataFrame:
    """One row a key; which one only matters if other columns differ, so those are reduced to their least first."""
    return df.groupBy(*keys).agg(*[F.min(c).alias(c) for c in df.columns if c not in keys])


def bitmap_ids(df: DataFrame, keys: list[str], value: str) -> DataFrame:
    """Distinct ids as bitmaps of 32,768 ids each: key, bucket, bits."""
    return df.groupBy(*keys, F.bitmap_bucket_number(value).alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(value)).alias("bits"))


def bitmap_intersection(bitmaps: DataFrame, need: int) -> DataFrame:
    """n: ids in all of `need` bitmaps, bucket by bucket."""
    both = bitmaps.groupBy("bucket").agg(F.bitmap_and_agg("bits").alias("bits"), F.count("*").alias("have")).where(F.col("have") == need)
    return both.agg(F.coalesce(F.sum(F.bitmap_count("bits")), F.lit(0)).cast("long").alias("n"))


def sample_ids(df: DataFrame, key: str, modulus: int, rest: int) -> DataFrame:
    return df.where(F.col(key) % modulus == rest)


def sample_hash(df: DataFrame, key: str, fraction: float, seed: int = 42) -> DataFrame:
    return df.where(F.pmod(F.xxhash64(key, F.lit(seed)), F.lit(1 << 20)) < int(fraction * (1 << 20)))


def reach(spark: SparkSession, view: str, hops: int) -> DataFrame:
    """gid, vid within so many hops of the least vertex of each graph.

    A join a hop over distinct vertices: a recursive query keeps every walk, and Spark ends it at a million rows."""
    edges = spark.table(view)
    sym = edges.select("gid", F.col("src").alias("vid"), F.col("dst").alias("to")).union(edges.select("gid", "dst", "src"))
    near = edges.groupBy("gid").agg(F.min("src").alias("vid"))
    for _ in range(hops):
        near = near.union(near.join(sym, ["gid", "vid"]).select("gid", "to")).distinct()
    return near


def layout(df: DataFrame, key: str, n: int | None = None) -> DataFrame:
    """Rows of a key together, so that later joins and aggregates on it move nothing."""
    return df.repartition(n, key) if n else df.repartition(key)


def save_bucketed(df: DataFrame, name: str, key: str, buckets: int) -> DataFrame:
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(name)
    return df.sparkSession.table(name)


def clean(df: DataFrame, labels: list[str], numbers: list[str]) -> DataFrame:
    """Missing labels become '?', unreadable numbers 0."""
    return df.withColumns({c: F.coalesce(F.col(c), F.lit("?")) for c in labels} | {c: F.coalesce(F.expr(f"try_cast({c} AS DOUBLE)"), F.lit(0.0)) for c in numbers})
