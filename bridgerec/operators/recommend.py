"""Neighbour-based recommenders: user-based, item-based, time-weighted; top-N; baselines."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window, functions as F

from . import graph


def item_neighbours(p: DataFrame, k: int | None, scope: str | None = None) -> DataFrame:
    """Each item's k most similar items; ``scope``: both ends in that domain."""
    e = graph.both_ways(p)
    if scope:
        e = e.where((F.col("dom") == scope) & (F.col("nbr_dom") == scope))
    return ranked(e, k)


def ranked(e: DataFrame, k: int | None) -> DataFrame:
    """The k most similar neighbours of each item of directed edges."""
    w = Window.partitionBy("item").orderBy(F.desc("sim"), "nbr")
    e = e.select("item", "nbr", "sim", F.row_number().over(w).alias("rank"))
    return e if k is None else e.where(F.col("rank") <= k)


def item_predict(nbrs: DataFrame, profile: DataFrame, stats: DataFrame, fill: str = "skip", alpha: float | None = None, by: tuple[str, ...] = (), wanted: DataFrame | None = None, short: bool = False) -> DataFrame:
    """Predictions for every user of ``profile`` and every item that lists one of the user's items.

    ``skip`` sums over rated neighbours. ``item_mean`` reads a missing rating as
    the item's mean: its term is 0 and its weight stays, so only the
    denominator grows, to all listed neighbours. ``alpha`` weighs a rating by
    its age; the age counts from the user's last step, as any origin cancels.
    ``by``: parameters of a sweep, columns of ``nbrs`` or of ``profile``; one of
    them may be alpha. ``wanted``: (user, item) pairs to predict, if not all.
    ``short``: no profile is longer than ``graph.HEAVY``; then wanted pairs meet
    neighbours and profiles as lists, and only neighbours that are rated become rows.
    """
    theirs, mine = [c for c in by if c in nbrs.columns], [c for c in by if c in profile.columns]
    decay = alpha is not None or "alpha" in by
    own = profile.select("user", F.col("item").alias("nbr"), "stars", *(["step"] if decay else []), *mine)
    means = stats.select("item", F.col("mean").alias("item_mean"))
    weight = F.lit(1.0)
    if decay:
        latest = Window.partitionBy("user", *[c for c in mine if c != "alpha"])
        own = own.withColumn("age", F.max("step").over(latest) - F.col("step"))
        weight = F.exp(-(F.col("alpha") if "alpha" in by else F.lit(alpha)) * F.col("age"))
    dev = F.col("stars") - F.col("nbr_mean")
    centred = own.join(means.withColumnRenamed("item", "nbr").withColumnRenamed("item_mean", "nbr_mean"), "nbr")
    if wanted is None:
        x = nbrs.join(centred, "nbr")
    elif short:
        ids = own.groupBy("user").agg(F.collect_set("nbr").alias("ids"))
        lists = nbrs.groupBy("item").agg(F.collect_list(F.struct("nbr", "sim", *theirs)).alias("ns"))
        met = wanted.select("user", "item").distinct().join(ids, "user").join(lists, "item").withColumn("hit", F.array_intersect("ids", "ns.nbr")).where(F.size("hit") > 0)
        rated = met.select("user", "item", F.explode(F.filter("ns", lambda n: F.array_contains(F.col("hit"), n["nbr"]))).alias("n"))
        x = rated.select("user", "item", "n.*").join(centred, ["user", "nbr"])
    else:
        x = wanted.select("user", "item").distinct().join(nbrs, "item").join(centred, ["user", "nbr"])
    sums = x.groupBy("user", "item", *by).agg(F.sum(F.col("sim") * dev * weight).alias("up"), F.sum(F.abs("sim") * weight).alias("down"), F.count("*").alias("support"))
    if fill == "item_mean":
        total = nbrs.groupBy("item", *theirs).agg(F.sum(F.abs("sim")).alias("total"))
        sums = sums.join(total, ["item", *theirs]).withColumn("down", F.col("total"))
    flat = F.round("down", 9) == 0
    pred = F.col("item_mean") + F.when(flat, 0.0).otherwise(F.col("up") / F.when(flat, 1.0).otherwise(F.col("down")))
    return sums.join(means, "item").select("user", "item", *by, pred.alias("pred"), "support", F.when(flat, "item_mean").alias("fallback"))


def centred_users(r: DataFrame) -> DataFrame:
    """(user, item, y, item_n): stars less the item's mean."""
    means = r.groupBy("item").agg(F.avg("stars").alias("item_mean"), F.count("*").alias("item_n"))
    return r.select("user", "item", "stars").join(means, "item").select("user", "item", "stars", (F.col("stars") - F.col("item_mean")).alias("y"), "item_n")


def rater_bundles(y: DataFrame, asked: DataFrame, listed: DataFrame) -> DataFrame:
    """Items' raters as lists for ``blocks``, as ``graph.bundles`` has users' items: there a user is the item. ``y``: ``centred_users``; ``asked`` and ``listed``: the users at either end."""
    mark = lambda df, name: df.select("user", F.lit(True).alias(name)).distinct()
    n_blocks = F.ceil(F.col("item_n") / graph.HEAVY).cast("int")
    of = y.groupBy("user").agg(F.sqrt(F.sum(F.col("y") * F.col("y"))).alias("norm"), F.count("*").alias("n"), F.sum(n_blocks).alias("load"))
    of = of.join(mark(asked, "asked"), "user", "left").join(mark(listed, "listed"), "user", "left").where("asked or listed")
    e = F.struct(F.col("user").alias("item"), F.col("y").alias("z"), "norm", "load", (2 * F.col("n")).alias("nl"), F.coalesce("asked", F.lit(False)).alias("asked"), F.coalesce("listed", F.lit(False)).alias("listed"))
    x = y.withColumn("blocks", n_blocks).join(of, "user")
    return x.groupBy(F.col("item").alias("user"), "blocks", F.pmod(F.hash("user"), F.col("blocks")).alias("own")).agg(F.collect_list(e).alias("es"))


def user_norms(r: DataFrame) -> DataFrame:
    """(user, norm, n): over whole profiles."""
    return centred_users(r).groupBy("user").agg(F.sqrt(F.sum(F.col("y") * F.col("y"))).alias("norm"), F.count("*").alias("n"))


def user_co_ratings(r: DataFrame, asked: DataFrame | None = None, heavy: int = graph.HEAVY) -> DataFrame:
    """(u, v, ya, yb): a row for each item that two users rated, in both directions.

    ``asked``: column user, the side u. Raters of an item beyond ``heavy`` are cut into blocks that
    each meet the asked ones under a key of their own, so that no task joins a whole popular item.
    """
    y = centred_users(r).withColumn("blocks", F.ceil(F.col("item_n") / heavy).cast("int"))
    a = y.select(F.col("user").alias("u"), "item", F.col("y").alias("ya"), F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("block"))
    if asked is not None:
        a = a.join(asked.select(F.col("user").alias("u")).distinct(), "u", "left_semi")
    b = y.select(F.col("user").alias("v"), "item", F.col("y").alias("yb"), F.pmod(F.hash("user"), F.col("blocks")).alias("block"))
    return a.join(b, ["item", "block"]).where("u <> v").select("u", "v", "ya", "yb")


def user_pairs(r: DataFrame, asked: DataFrame | None = None) -> DataFrame:
    """(u, v, dot, common, norm_a, norm_b, n_a, n_b, sim) of users who share an item; norms over whole profiles."""
    sums = user_co_ratings(r, asked).groupBy("u", "v").agg(F.sum(F.col("ya") * F.col("yb")).alias("dot"), F.count("*").alias("common"))
    n = user_norms(r)
    of = lambda k, s: n.select(F.col("user").alias(k), F.col("norm").alias(f"norm_{s}"), F.col("n").alias(f"n_{s}"))
    sim = graph.ratio(F.col("dot"), F.round(F.col("norm_a") * F.col("norm_b"), 12))
    return sums.join(of("u", "a"), "u").join(of("v", "b"), "v").withColumn("sim", sim)


def user_similarities(r: DataFrame, asked: DataFrame | None = None) -> DataFrame:
    """Item-mean-centred similarity of users. ``asked``: column user, the query side."""
    return user_pairs(r, asked).select("u", "v", "sim")


def nearest_users(sims: DataFrame, k: int | None) -> DataFrame:
    w = Window.partitionBy("u").orderBy(F.desc("sim"), "v")
    s = sims.withColumn("rank", F.row_number().over(w))
    return s if k is None else s.where(F.col("rank") <= k)


def user_predict(nbrs: DataFrame, r: DataFrame, fill: str = "skip", own: DataFrame | None = None, by: tuple[str, ...] = (), wanted: DataFrame | None = None, short: bool = False) -> DataFrame:
    """Mean of the user and weighted deviations of the neighbours; the user's mean is over ``own`` (else r).

    ``by``: parameters of a sweep, columns of ``nbrs`` (and of ``own``). ``wanted``: (user, item) pairs to predict, if not all.
    ``short``: no profile is longer than ``graph.HEAVY``; then a user's wanted items meet each neighbour's as lists.

    With ``item_mean`` every neighbour rates every item, a missing rating being
    the item's mean. Sums over all neighbours need no dense matrix: they are
    mean_i * sum(sim) - sum(sim * mean_v), corrected by the real ratings.
    """
    mean_v = r.groupBy("user").agg(F.avg("stars").alias("mean_v")).withColumnRenamed("user", "v")
    base = r if own is None else own
    mine = [c for c in by if c in base.columns]
    mean_u = base.groupBy(F.col("user").alias("u"), *mine).agg(F.avg("stars").alias("mean_u"))
    real_stars = r.select(F.col("user").alias("v"), "item", "stars")
    x = nbrs.join(mean_v, "v").join(real_stars, "v")
    if wanted is not None and short:
        theirs = [c for c in by if c in nbrs.columns]
        want = wanted.groupBy(F.col("user").alias("u")).agg(F.collect_set("item").alias("want"))
        lists = r.groupBy(F.col("user").alias("v")).agg(F.avg("stars").alias("mean_v"), F.collect_list(F.struct("item", "stars")).alias("es"))
        each = nbrs.groupBy("u", "v").agg(F.collect_list(F.struct("sim", *theirs)).alias("ns"))
        met = each.join(want, "u").join(lists, "v").withColumn("hit", F.array_intersect("want", "es.item")).where(F.size("hit") > 0)
        met = met.select("u", "v", "mean_v", "ns", F.explode(F.filter("es", lambda e: F.array_contains(F.col("hit"), e["item"]))).alias("e"))
        x = met.select("u", "v", "mean_v", "e.*", F.explode("ns").alias("n")).select("u", "v", "mean_v", "item", "stars", "n.*")
    elif wanted is not None:
        x = nbrs.join(wanted.select(F.col("user").alias("u"), "item").distinct(), "u").join(real_stars, ["v", "item"]).join(mean_v, "v")
    if fill == "skip":
        s = x.groupBy("u", "item", *by).agg(F.sum(F.col("sim") * (F.col("stars") - F.col("mean_v"))).alias("up"), F.sum(F.abs("sim")).alias("down"), F.count("*").alias("support"))
    else:
        means = r.groupBy("item").agg(F.avg("stars").alias("item_mean"))
        real = x.join(means, "item").groupBy("u", "item", "item_mean", *by).agg(F.sum(F.col("sim") * (F.col("stars") - F.col("item_mean"))).alias("more"), F.count("*").alias("support"))
        every = nbrs.join(mean_v, "v").groupBy("u", *by).agg(F.sum("sim").alias("s"), F.sum(F.col("sim") * F.col("mean_v")).alias("sm"), F.sum(F.abs("sim")).alias("down"))
        s = real.join(every, ["u", *by]).withColumn("up", F.col("item_mean") * F.col("s") - F.col("sm") + F.col("more"))
    flat = F.round("down", 9) == 0
    pred = F.col("mean_u") + F.when(flat, 0.0).otherwise(F.col("up") / F.when(flat, 1.0).otherwise(F.col("down")))
    return s.join(mean_u, ["u", *mine]).select(F.col("u").alias("user"), "item", *by, pred.alias("pred"), "support", F.when(flat, "user_mean").alias("fallback"))


def top_n(pred: DataFrame, seen: DataFrame, n: int = 10) -> DataFrame:
    """The n best predictions of items that the user has not seen."""
    w = Window.partitionBy("user").orderBy(F.desc(graph.rounded(F.col("pred"))), "item")
    return pred.join(seen.select("user", "item").distinct(), ["user", "item"], "left_anti").withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= n)


def remote_neighbours(train: DataFrame, asked: DataFrame, k: int, src: str = "src", tgt: str = "tgt", wanted: DataFrame | None = None) -> DataFrame:
    """Nearest users by source ratings, among those with target ratings; then their target ratings predict."""
    target = train.where(F.col("domain") == tgt)
    sims = user_similarities(train.where(F.col("domain") == src), asked)
    sims = sims.join(target.select(F.col("user").alias("v")).distinct(), "v", "left_semi")
    return user_predict(nearest_users(sims, k), target, own=train.where(F.col("domain") == src), wanted=wanted)


def merged_similarities(train: DataFrame, asked: DataFrame) -> DataFrame:
    """The mean of the two domains' user similarities, over those that are defined."""
    each = [user_similarities(train.where(F.col("domain") == d), asked) for d in ("src", "tgt")]
    return each[0].unionByName(each[1]).groupBy("u", "v").agg(graph.rounded(F.avg("sim")).alias("sim"))
