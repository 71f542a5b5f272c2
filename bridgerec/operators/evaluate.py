"""Splits, errors, coverage, genre sub-domains, item look-up."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window, functions as F


def straddlers(r: DataFrame) -> DataFrame:
    return r.groupBy("user").agg(F.count_distinct("domain").alias("d")).where("d > 1").select("user")


def cold_start(r: DataFrame, tgt: str = "tgt") -> DataFrame:
    """``part``: hidden for the target ratings of every fifth straddler, else train."""
    test = straddlers(r).where(F.floor(F.col("user") / 5) % 5 == 0).withColumn("test", F.lit(True))
    return r.join(test, "user", "left").withColumn("part", F.when(F.col("test") & (F.col("domain") == tgt), "hidden").otherwise("train")).drop("test")


def sparse(r: DataFrame, aux: int, least: int = 10, tgt: str = "tgt") -> DataFrame:
    """As cold_start, for test straddlers with ``least`` ratings in each domain; their first ``aux`` target ratings stay visible."""
    per = r.groupBy("user").agg(F.count_if(F.col("domain") == tgt).alias("nt"), F.count_if(F.col("domain") != tgt).alias("ns"))
    test = per.where((F.col("nt") >= least) & (F.col("ns") >= least) & (F.floor(F.col("user") / 5) % 5 == 0)).select("user", F.lit(True).alias("test"))
    w = Window.partitionBy("user", "domain").orderBy("ts", "item")
    x = r.join(test, "user", "left").withColumn("nth", F.row_number().over(w))
    hit = F.col("test") & (F.col("domain") == tgt)
    return x.withColumn("part", F.when(hit & (F.col("nth") <= aux), "visible_aux").when(hit, "hidden").otherwise("train")).drop("test", "nth")


def errors(pred: DataFrame, truth: DataFrame, means: DataFrame, grid: DataFrame | None = None) -> DataFrame:
    """n_pred, coverage and mae over all hidden ratings, clamped to 1..5; what has no prediction gets the item's mean, else 3.

    ``grid``: the settings of a sweep, a small table of columns that ``pred`` has; a row for each.
    """
    by = grid.columns if grid is not None else []
    p = pred.select("user", "item", *by, "pred", "fallback")
    want = truth.select("user", "item", F.col("stars").alias("truth"))
    if by:
        want = want.crossJoin(F.broadcast(grid))
    x = want.join(p, ["user", "item", *by], "left").join(means.select("item", F.col("mean").alias("item_mean")), "item", "left")
    value = F.greatest(F.lit(1.0), F.least(F.lit(5.0), F.coalesce("pred", "item_mean", F.lit(3.0))))
    agg = [F.count("*").alias("n_pred"), F.round(F.avg((F.col("pred").isNotNull() & F.col("fallback").isNull()).cast("int")), 6).alias("coverage"), F.round(F.avg(F.abs(value - F.col("truth"))), 6).alias("mae")]
    return x.groupBy(*by).agg(*agg) if by else x.agg(*agg)


def assert_mae_range(mae: float, low: int = 1, high: int = 5) -> None:
    if not 0 <= mae <= high - low:
        raise ValueError("an error outside the range of stars")


def genres(parts: DataFrame) -> DataFrame:
    return parts.select(F.col("p_partkey").alias("item"), F.explode(F.split("p_name", " ")).alias("genre")).distinct()


def genre_counts(parts: DataFrame) -> DataFrame:
    """Genres by size, dealt in turn to two sub-domains."""
    w = Window.orderBy(F.desc("n_items"), "genre")
    return genres(parts).groupBy("genre").agg(F.count("*").alias("n_items")).withColumn("rank", F.row_number().over(w)).withColumn("sub", F.col("rank") % 2)


def genre_split(parts: DataFrame) -> DataFrame:
    """Each item goes where most of its genres are; ties to the first."""
    g = genres(parts).join(F.broadcast(genre_counts(parts).select("genre", "sub")), "genre")
    ones = F.sum(F.col("sub"))
    return g.groupBy("item").agg(F.when(ones * 2 >= F.count("*"), "src").otherwise("tgt").alias("domain"))


def lookup(parts: DataFrame, p: DataFrame, cross_sim: DataFrame, query: str, n: int = 5) -> DataFrame:
    """For items whose name has the query: the best items of their own domain by edges, and of the other by paths."""
    from .graph import both_ways

    hits = parts.where(F.contains(F.lower("p_name"), F.lit(query.lower()))).select(F.col("p_partkey").alias("item"))
    same = both_ways(p.where("dom_a = dom_b")).join(hits, "item", "left_semi").select("item", "nbr", F.col("sim").alias("value"), F.lit("same").alias("kind"))
    other = cross_sim.select(F.col("src_item").alias("item"), F.col("tgt_item").alias("nbr"), F.col("path_sim").alias("value")).join(hits, "item", "left_semi").withColumn("kind", F.lit("cross"))
    w = Window.partitionBy("item", "kind").orderBy(F.desc("value"), "nbr")
    return same.unionByName(other).withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= n)
