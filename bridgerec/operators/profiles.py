"""Stand-in items and mapped profiles, plain and private."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window, functions as F

from ..functions.rng import gumbel, uniform

#: The mechanism's global sensitivity: similarities span two units.
SENSITIVITY = 2.0


def best(cs: DataFrame, m: int = 1) -> DataFrame:
    """The m stand-ins of each source item with the largest path similarity; ties to the smaller id."""
    w = Window.partitionBy("src_item").orderBy(F.desc("path_sim"), "tgt_item")
    return cs.select("src_item", "tgt_item", "path_sim", F.row_number().over(w).alias("rank")).where(F.col("rank") <= m)


def private_probs(cs: DataFrame, eps: float) -> DataFrame:
    """The exponential mechanism's probabilities, computed from the largest score down."""
    w = Window.partitionBy("src_item")
    x = cs.select("src_item", "tgt_item", "path_sim").withColumn("v", eps * F.col("path_sim") / (2 * SENSITIVITY))
    x = x.withColumn("e", F.exp(F.col("v") - F.max("v").over(w)))
    return x.select("src_item", "tgt_item", "path_sim", (F.col("e") / F.sum("e").over(w)).alias("prob"))


def private_grid(cs: DataFrame, grid: DataFrame, seed: str) -> DataFrame:
    """``private`` by Gumbel noise for each eps of a small table, in one aggregate."""
    noise = gumbel(seed, F.lit("standin"), F.col("src_item"), F.col("tgt_item"))
    x = cs.withColumn("noise", noise).crossJoin(F.broadcast(grid)).withColumn("v", F.round(F.col("eps") * F.col("path_sim") / (2 * SENSITIVITY) + F.col("noise"), 12))
    return x.groupBy("src_item", "eps").agg(F.max_by("tgt_item", F.struct("v", "tgt_item")).alias("tgt_item"))


def private(cs: DataFrame, eps: float, seed: str, method: str = "gumbel") -> DataFrame:
    """One draw for each source item. ``gumbel``: the largest score plus Gumbel noise, one aggregate; ``cdf``: the first whose running probability passes a uniform."""
    if method == "gumbel":
        noisy = F.round(eps * F.col("path_sim") / (2 * SENSITIVITY) + gumbel(seed, F.lit("standin"), F.col("src_item"), F.col("tgt_item")), 12)
        return cs.withColumn("v", noisy).groupBy("src_item").agg(F.max_by(F.struct("tgt_item", "path_sim"), F.struct("v", "tgt_item")).alias("x")).select("src_item", "x.tgt_item", "x.path_sim", F.lit(1).alias("rank"))
    w = Window.partitionBy("src_item").orderBy("tgt_item").rowsBetween(Window.unboundedPreceding, 0)
    p = private_probs(cs, eps).withColumn("cdf", F.sum("prob").over(w)).withColumn("u", uniform(seed, F.lit("cdf"), F.col("src_item")))
    hit = p.where(F.col("cdf") >= F.col("u") - 1e-12).groupBy("src_item").agg(F.min(F.struct("tgt_item", "path_sim")).alias("x"))
    return hit.select("src_item", "x.tgt_item", "x.path_sim", F.lit(1).alias("rank"))


def unmapped(items: DataFrame, mapping: DataFrame, src: str = "src") -> DataFrame:
    return items.where(F.col("domain") == src).select(F.col("item").alias("src_item")).distinct().join(mapping, "src_item", "left_anti")


def complete(mapping: DataFrame, stats: DataFrame, fallback: str = "drop", src: str = "src", tgt: str = "tgt") -> DataFrame:
    """(src_item, tgt_item, fallback): the mapping, and for source items that no path reaches nothing (``drop``) or the target's most rated item (``popular``)."""
    known = mapping.select("src_item", "tgt_item", F.lit(False).alias("fallback"))
    if fallback == "drop":
        return known
    if fallback != "popular":
        raise ValueError("fallback is drop or popular")
    top = stats.where(F.col("domain") == tgt).agg(F.max_by("item", F.struct("n", -F.col("item"))).alias("tgt_item"))
    return known.unionByName(unmapped(stats, mapping, src).crossJoin(F.broadcast(top)).select("src_item", "tgt_item", F.lit(True).alias("fallback")))


def mapped(r: DataFrame, mapping: DataFrame, src: str = "src", tgt: str = "tgt", collision: str = "mean", by: tuple[str, ...] = ()) -> DataFrame:
    """Source ratings under the names of their stand-ins; several on one item give their mean (or the latest) and the latest step. ``by``: parameters of a sweep in the mapping."""
    m = r.where(F.col("domain") == src).join(mapping.select(F.col("src_item").alias("item"), "tgt_item", *by), "item")
    stars = F.avg("stars") if collision == "mean" else F.max_by(F.col("stars").cast("double"), F.struct("step", "item"))
    return m.groupBy("user", F.col("tgt_item").alias("item"), *by).agg(stars.alias("stars"), F.max("step").alias("step")).select("user", "item", F.lit(tgt).alias("domain"), "stars", "step", F.lit("mapped").alias("origin"), *by)


def with_native(profile: DataFrame, r: DataFrame, tgt: str = "tgt", by: tuple[str, ...] = ()) -> DataFrame:
    """The mapped profile behind the user's own target ratings; own ratings win. ``by``: parameters of a sweep in the profile, for each of which the own ratings are added."""
    own = r.where(F.col("domain") == tgt).join(profile.select("user", *by).distinct(), "user").select("user", "item", "domain", F.col("stars").cast("double").alias("stars"), "step", F.lit("native").alias("origin"), *by)
    return own.unionByName(profile.join(own, ["user", "item", *by], "left_anti"))
