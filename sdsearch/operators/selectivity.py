"""How much a fragment tells graphs apart: its mean distance over the database."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .index import FragmentIndex
from .rangequery import distance_of, within


def weights(dist: DataFrame, n: int, sigma: float, lam: float = 1.0, all_probes: DataFrame | None = None) -> DataFrame:
    """probe, w, n_hit. Graphs that a probe doesn't reach count as lam * sigma, so do nearer ones beyond it.

    all_probes (probe): also gives those that reach no graph, which an aggregate alone would lose."""
    found = dist.groupBy("probe").agg(F.sum("d").alias("s"), F.count("*").alias("n_hit"))
    if all_probes is not None:
        found = all_probes.join(found, "probe", "left").select("probe", F.coalesce("s", F.lit(0.0)).alias("s"), F.coalesce("n_hit", F.lit(0)).cast("long").alias("n_hit"))
    return found.select("probe", ((F.col("s") + (F.lit(n) - F.col("n_hit")) * F.lit(lam * sigma)) / F.lit(max(n, 1))).alias("w"), "n_hit")


def drop_weak(weighted: DataFrame, eps: float | None) -> DataFrame:
    return weighted if eps is None else weighted.where(F.col("w") > eps)


def catalog(index: FragmentIndex, max_sigma: float) -> DataFrame:
    """class_key, vec, dist, n_graphs: for each known vector how many graphs are how far, as a table made beforehand.

    The dictionary meets its own rearrangements shape by shape, in tables throughout."""
    forms = F.lit(None)
    for key, sk in sorted(index.skeletons.items()):
        perms = sk.perms(index.distance.use_e, index.distance.use_v)
        forms = F.when(F.col("class_key") == key, F.array_distinct(F.array(*[F.array(*[F.col("vec")[i] for i in p]) for p in perms]))).otherwise(forms)
    asked = index.dictionary.select("class_key", F.col("seq_id").alias("probe"), F.explode(forms).alias("qvec"))
    hits = within(index.dictionary.join(asked, "class_key").withColumn("d", distance_of(index, set(index.skeletons))), max_sigma)
    near = index.postings.join(hits, ["class_key", "seq_id"]).groupBy("class_key", "probe", "gid").agg(F.min("d").alias("dist"))
    counted = near.groupBy("class_key", F.col("probe").alias("seq_id"), "dist").agg(F.count("*").alias("n_graphs"))
    return counted.join(index.dictionary, ["class_key", "seq_id"]).select("class_key", "vec", "dist", "n_graphs")


def from_catalog(table: DataFrame, n: int, sigma: float, lam: float = 1.0) -> DataFrame:
    """class_key, vec, w for the vectors of a catalogue, without touching postings."""
    within = table.where(F.col("dist") <= sigma).groupBy("class_key", "vec").agg(F.sum(F.col("dist") * F.col("n_graphs")).alias("s"), F.sum("n_graphs").alias("m"))
    return within.select("class_key", "vec", ((F.col("s") + (F.lit(n) - F.col("m")) * F.lit(lam * sigma)) / F.lit(max(n, 1))).alias("w"))


def sampled(dist: DataFrame, graphs: DataFrame, sigma: float, fraction: float, lam: float = 1.0, seed: int = 42) -> DataFrame:
    """probe, w, error: the mean over a sample of graphs by hash, with its standard error."""
    chosen = F.pmod(F.xxhash64("gid", F.lit(seed)), F.lit(1 << 20)) < int(fraction * (1 << 20))
    n = graphs.where(chosen).count()
    far = lam * sigma
    found = dist.where(chosen).groupBy("probe").agg(F.sum("d").alias("s"), F.sum(F.col("d") * F.col("d")).alias("q"), F.count("*").alias("m"))
    mean = (F.col("s") + (F.lit(n) - F.col("m")) * far) / F.lit(max(n, 1))
    square = (F.col("q") + (F.lit(n) - F.col("m")) * far * far) / F.lit(max(n, 1))
    return found.select("probe", mean.alias("w"), F.sqrt(F.greatest(square - mean * mean, F.lit(0.0)) / F.lit(max(n, 1))).alias("error"))
