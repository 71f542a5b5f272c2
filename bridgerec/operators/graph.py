"""Items as a graph: statistics, pair edges, similarities, tiers, pruning.

Similarities are kept to nine digits, so that orders of summation don't decide ties.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window, functions as F

from ..sources.stages import Pick

#: Ratings of a user that one block of the co-rating join has; a longer profile is joined block by block.
HEAVY = 2000


def rounded(x: Column, digits: int = 9) -> Column:
    """A double to so many digits, without negative zero. What lies halfway goes by the scaled double, as SQL engines do it, not by its decimals: means of two rounded similarities often lie there, and decide ties."""
    return F.round(x * F.lit(10.0**digits)) / F.lit(10.0**digits) + F.lit(0.0)


def ratio(a: Column, b: Column) -> Column:
    """a / b to nine digits, 0 where b is 0."""
    return F.when(b == 0, F.lit(0.0)).otherwise(rounded(a / b))


def user_stats(r: DataFrame) -> DataFrame:
    return r.groupBy("user").agg(F.count("*").alias("n"), F.sum("stars").alias("sum_stars"), F.avg("stars").alias("mean"))


def item_stats(r: DataFrame) -> DataFrame:
    """Counts and means, the norm of the user-centred ratings of all raters, and the ``load``: the blocks of the raters' profiles."""
    mean = user_stats(r).select("user", F.col("mean").alias("user_mean"), F.ceil(F.col("n") / HEAVY).alias("blocks"))
    z = F.col("stars") - F.col("user_mean")
    return r.join(mean, "user").groupBy("item", "domain").agg(F.count("*").alias("n"), F.sum("stars").alias("sum_stars"), F.avg("stars").alias("mean"), F.sqrt(F.sum(z * z)).alias("norm"), F.sqrt(F.sum(F.col("stars") * F.col("stars"))).alias("raw_norm"), F.sum("blocks").alias("load"))


def centred(r: DataFrame, heavy: int = HEAVY) -> DataFrame:
    """Ratings with what co-ratings need of their user and item."""
    us = user_stats(r).select("user", F.col("mean").alias("user_mean"), F.ceil(F.col("n") / heavy).cast("int").alias("blocks"))
    its = r.groupBy("item").agg(F.count("*").alias("item_n"), F.sum("stars").alias("item_sum"))
    return r.join(us, "user").join(its, "item").select(
        "user", "item", "domain", "stars", "blocks", (F.col("stars") - F.col("user_mean")).alias("z"), (F.col("stars") * F.col("item_n") >= F.col("item_sum")).alias("likes"),
        (F.col("stars") - F.col("item_sum") / F.col("item_n")).alias("y"), F.pmod(F.hash("item"), F.col("blocks")).alias("own"),
    )


def co_ratings(r: DataFrame, heavy: int = HEAVY, c: DataFrame | None = None) -> DataFrame:
    """A row for each user and pair of their items (item_a < item_b), with centred stars and likes. ``c``: ``centred(r)``, or rows of it.

    Profiles beyond ``heavy`` are cut into blocks by a hash of the item; every two
    blocks meet under a key of their own, so that no task joins a whole one.
    """
    c = centred(r, heavy) if c is None else c
    other = F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("other")

    def side(s: str, i: str, j: str) -> DataFrame:
        return c.select("user", F.col("own").alias(i), F.col("item").alias(f"item_{s}"), F.col("domain").alias(f"dom_{s}"), F.col("stars").alias(f"stars_{s}"), F.col("z").alias(f"z_{s}"), F.col("y").alias(f"y_{s}"), F.col("likes").alias(f"likes_{s}"), other.alias(j))

    return side("a", "i", "j").join(side("b", "j", "i"), ["user", "i", "j"]).where("item_a < item_b").drop("i", "j")


def pair_stats(r: DataFrame, stats: DataFrame | None = None, min_common: int = 1, c: DataFrame | None = None) -> DataFrame:
    """Pair edges: every sum that any similarity needs, in one aggregate. ``c``: ``centred(r)``."""
    stats = item_stats(r) if stats is None else stats
    # Items have one domain each: the keys are two numbers, and domains come with the items' statistics.
    sums = co_ratings(r, c=c).groupBy("item_a", "item_b").agg(
        F.sum(F.col("z_a") * F.col("z_b")).alias("dot"), F.count("*").alias("n_common"), F.count_if(F.col("likes_a") == F.col("likes_b")).alias("agree"),
        F.sum(F.col("stars_a") * F.col("stars_b")).alias("raw_dot"), F.sum("stars_a").alias("sx"), F.sum("stars_b").alias("sy"),
        F.sum(F.col("stars_a") * F.col("stars_a")).alias("sxx"), F.sum(F.col("stars_b") * F.col("stars_b")).alias("syy"),
    )

    def of(s: str) -> DataFrame:
        return stats.select(F.col("item").alias(f"item_{s}"), F.col("domain").alias(f"dom_{s}"), F.col("n").alias(f"n_{s}"), F.col("norm").alias(f"norm_{s}"), F.col("raw_norm").alias(f"raw_norm_{s}"))

    p = sums.where(F.col("n_common") >= min_common).join(of("a"), "item_a").join(of("b"), "item_b")
    return p.withColumns({"sim": adjusted_cosine(), "agree_norm": rounded(F.col("agree") / (F.col("n_a") + F.col("n_b") - F.col("n_common")))})


def bundles(c: DataFrame, stats: DataFrame, t: DataFrame) -> DataFrame:
    """Users' profiles as lists of what pairs need of an item, cut into blocks as for ``co_ratings``. ``c``: ``centred(r)``; ``t``: tiers."""
    of = stats.select("item", "n", "norm", "load").join(t.select("item", "tier"), "item")
    return c.select("user", "blocks", "own", "item", "domain", "z", "likes").join(of, "item").groupBy("user", "blocks", "own").agg(F.collect_list(F.struct("item", "domain", "tier", "z", "likes", "n", "norm", "load", (2 * F.col("n") + F.col("likes").cast("int")).alias("nl"))).alias("es"))


def met_blocks(b: DataFrame) -> DataFrame:
    """(xs, ys): every two blocks of a profile, a block with itself among them. Profiles of one block meet themselves without a join."""
    cut, other = b.where("blocks > 1"), F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))
    x = cut.select("user", F.col("own").alias("i"), other.alias("j"), F.col("es").alias("xs"))
    y = cut.select("user", other.alias("i"), F.col("own").alias("j"), F.col("es").alias("ys"))
    return b.where("blocks = 1").select(F.col("es").alias("xs"), F.col("es").alias("ys")).unionByName(x.join(y, ["user", "i", "j"]).select("xs", "ys"))


def meetings(b: DataFrame, where: str, pick: Pick | None = None) -> DataFrame:
    """A row for each user and ordered pair of their items, where ``where`` holds of both ends a and b, as far as ``pick`` takes the first.

    Rows are dealt by item, so that all of a pair's meet; an item beyond ``HEAVY`` raters is cut into parts by a hash of the neighbour.
    """
    a = met_blocks(b).select(F.explode("xs").alias("a"), "ys")
    m = (a.where(pick("a.item")) if pick else a).select("a", F.explode("ys").alias("b")).where("a.item <> b.item").where(where)
    ends = [F.col(f"{s}.{c}").alias(n) for s, names in (("a", ("item", "dom", "tier", "za", "n_a", "norm_a")), ("b", ("nbr", "nbr_dom", "nbr_tier", "zb", "n_b", "norm_b"))) for c, n in zip(("item", "domain", "tier", "z", "n", "norm"), names)]
    part = F.pmod(F.hash("b.item"), F.ceil(F.col("a.n") / HEAVY).cast("int")).alias("part")
    return m.select(*ends, (F.col("a.likes") == F.col("b.likes")).alias("same"), part).repartition("item", "part")


def directed_pairs(m: DataFrame) -> DataFrame:
    """Edges item → nbr with similarities, of the pairs that meet in ``m``; each item's are whole."""
    ends = ["dom", "nbr_dom", "tier", "nbr_tier", "n_a", "n_b", "norm_a", "norm_b"]
    p = m.groupBy("item", "part", "nbr").agg(*(F.any_value(c).alias(c) for c in ends), F.sum(F.col("za") * F.col("zb")).alias("dot"), F.count("*").alias("n_common"), F.count_if("same").alias("agree"))
    return p.withColumns({"sim": adjusted_cosine(), "agree_norm": rounded(F.col("agree") / (F.col("n_a") + F.col("n_b") - F.col("n_common")))})


def adjusted_cosine() -> Column:
    return ratio(F.col("dot"), F.col("norm_a") * F.col("norm_b"))


def cosine() -> Column:
    return ratio(F.col("raw_dot"), F.col("raw_norm_a") * F.col("raw_norm_b"))


def pearson() -> Column:
    """Over the common raters."""
    n = F.col("n_common")
    up = n * F.col("raw_dot") - F.col("sx") * F.col("sy")
    return ratio(up, F.sqrt(n * F.col("sxx") - F.col("sx") * F.col("sx")) * F.sqrt(n * F.col("syy") - F.col("sy") * F.col("sy")))


def split_by_domain(p: DataFrame) -> tuple[DataFrame, DataFrame]:
    return p.where("dom_a = dom_b"), p.where("dom_a <> dom_b")


def both_ways(p: DataFrame) -> DataFrame:
    """Directed edges item → nbr."""
    cols = ["sim", "agree", "agree_norm"]
    return p.select(F.col("item_a").alias("item"), F.col("item_b").alias("nbr"), F.col("dom_a").alias("dom"), F.col("dom_b").alias("nbr_dom"), *cols).union(
        p.select(F.col("item_b"), F.col("item_a"), F.col("dom_b"), F.col("dom_a"), *cols)
    )


def bridges(p: DataFrame) -> DataFrame:
    return both_ways(p.where("dom_a <> dom_b")).select("item", F.col("dom").alias("domain")).distinct()


def tiers(items: DataFrame, p: DataFrame) -> DataFrame:
    """BB: has an edge into the other domain. NB: another with an edge to such an item of its domain. NN: the rest."""
    bb = bridges(p).select("item").withColumn("bridge", F.lit(True))
    near = both_ways(p.where("dom_a = dom_b")).join(bb.select(F.col("item").alias("nbr")), "nbr", "left_semi").select("item").distinct().withColumn("near", F.lit(True))
    tier = F.when(F.col("bridge"), "BB").when(F.col("near"), "NB").otherwise("NN")
    return items.select("item", "domain").distinct().join(bb, "item", "left").join(near, "item", "left").select("item", "domain", tier.alias("tier"))


def rated_tiers(r: DataFrame) -> DataFrame:
    """``tiers`` of all pairs that share a user, without the pairs: items share users of both domains, or users of such an item."""
    joint = r.groupBy("user").agg(F.count_distinct("domain").alias("d")).where("d > 1").select("user")
    bb = r.join(joint, "user", "left_semi").select("item").distinct().withColumn("bridge", F.lit(True))
    beside = r.join(bb, "item", "left_semi").select("user", "domain").distinct()
    near = r.join(beside, ["user", "domain"], "left_semi").select("item").distinct().withColumn("near", F.lit(True))
    tier = F.when(F.col("bridge"), "BB").when(F.col("near"), "NB").otherwise("NN")
    return r.select("item", "domain").distinct().join(bb, "item", "left").join(near, "item", "left").select("item", "domain", tier.alias("tier"))


def layer_edges(p: DataFrame, t: DataFrame, drop_zero: bool = True) -> DataFrame:
    """Directed edges between adjacent layers, with both tiers."""
    e = both_ways(p.where("agree > 0") if drop_zero else p)
    e = e.join(t.select("item", "tier"), "item").join(t.select(F.col("item").alias("nbr"), F.col("tier").alias("nbr_tier")), "nbr")
    steps = F.concat_ws("-", "tier", "nbr_tier")
    return e.where(((F.col("dom") == F.col("nbr_dom")) & steps.isin("NN-NB", "NB-NN", "NB-BB", "BB-NB")) | ((F.col("dom") != F.col("nbr_dom")) & (steps == "BB-BB")))


def best_by_tier(e: DataFrame, k: int) -> DataFrame:
    w = Window.partitionBy("item", "nbr_dom", "nbr_tier").orderBy(F.desc("sim"), "nbr")
    return e.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).drop("rank")


def top_k_by_tier(p: DataFrame, t: DataFrame, k: int | None, direction: str = "out", drop_zero: bool = True) -> DataFrame:
    """Every item's k best in each adjacent layer.

    ``out``: an edge is kept for the end that lists it; ``either``: for both ends
    if one lists it; ``both``: only if each lists the other.
    """
    e = layer_edges(p, t, drop_zero)
    if k is not None:
        e = best_by_tier(e, k)
    if direction == "out":
        return e
    back = e.select(F.col("nbr").alias("item"), F.col("item").alias("nbr"))
    if direction == "both":
        return e.join(back, ["item", "nbr"], "left_semi")
    turned = e.select(F.col("nbr").alias("item"), F.col("item").alias("nbr"), F.col("nbr_dom").alias("dom"), F.col("dom").alias("nbr_dom"), "sim", "agree", "agree_norm", F.col("nbr_tier").alias("tier"), F.col("tier").alias("nbr_tier"))
    return e.unionByName(turned).dropDuplicates(["item", "nbr"])
