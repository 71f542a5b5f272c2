"""Differentially private neighbours and predictions.

Epsilon of the recommendation step is spent in halves: one on the choice of
neighbours, one on noise. k draws without replacement by exponential weights
are one sort by weight plus Gumbel noise.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window, functions as F

from ..functions.rng import gumbel, laplace
from . import graph, recommend

#: The least sensitivity that divides.
FLOOR = 1e-6


@dataclass(frozen=True)
class PrivacyBudget:
    eps: float = 0.3
    eps2: float = 0.8
    rho: float = 0.1
    k: int = 50

    def __post_init__(self) -> None:
        if min(self.eps, self.eps2) <= 0 or not 0 < self.rho < 1 or self.k < 1:
            raise ValueError("budgets and k are positive, rho lies between 0 and 1")

    def split(self) -> dict[str, float]:
        """What each step spends; selections of different items compose, so totals grow with their count."""
        return {"standin": self.eps, "neighbours": self.eps2 / 2, "noise": self.eps2 / 2}

    def total(self, standins: int, lists: int) -> float:
        """Sequential composition over so many stand-ins and neighbour lists."""
        return standins * self.eps + lists * self.eps2


def largest_change(co: DataFrame, pairs: DataFrame, key: list[str], mode: str, *keep: str) -> DataFrame:
    """ss per pair: how far the similarity can move when one common entry leaves both vectors.

    ``co``: the key and the two vectors' values za, zb at each common entry; ``pairs``: the key, dot,
    norm_a, norm_b, sim, and what to ``keep``. ``printed`` takes the largest signed value of the two terms, ``exact`` the
    largest absolute change. A norm that vanishes with the entry moves the similarity by its whole
    value. One exchange brings entries to their pair's sums, and the maximum needs no other.
    """
    return change_of(co.join(pairs.select(*key, *keep, "dot", "norm_a", "norm_b", "sim"), key), key, mode, *keep)


def change_of(x: DataFrame, key: list[str], mode: str, *keep: str) -> DataFrame:
    """``largest_change`` of common entries that have their pair's sums already."""
    rest = [F.sqrt(F.greatest(F.lit(0.0), F.round(F.col(f"norm_{s}") ** 2 - F.col(f"z{s}") ** 2, 9))) for s in "ab"]
    x = x.withColumn("left", F.round(rest[0] * rest[1], 9))
    prod, gone = F.col("za") * F.col("zb"), F.col("left") == 0
    safe = F.when(gone, 1.0).otherwise(F.col("left"))
    term = F.greatest(prod / safe, F.col("dot") / safe - F.col("sim")) if mode == "printed" else F.abs((F.col("dot") - prod) / safe - F.col("sim"))
    change = F.when(gone, F.abs("sim")).otherwise(term)
    return x.groupBy(*key).agg(*(F.any_value(c).alias(c) for c in keep), (F.round(F.max(change), 9) + F.lit(0.0)).alias("ss"))


def sensitivity(r: DataFrame, pairs: DataFrame, mode: str = "exact", c: DataFrame | None = None) -> DataFrame:
    """ss per pair of items, when one common user leaves. ``pairs``: pair edges of r; ``c``: ``graph.centred(r)``, or the rows of it that the pairs have."""
    co = graph.co_ratings(r, c=c).select("item_a", "item_b", F.col("z_a").alias("za"), F.col("z_b").alias("zb"))
    return largest_change(co, pairs, ["item_a", "item_b"], mode, "dom_a", "dom_b")


def user_sensitivity(r: DataFrame, pairs: DataFrame, asked: DataFrame | None = None, mode: str = "exact") -> DataFrame:
    """ss per pair of users (u, v): the same on users' vectors, when one common item leaves.

    So the budget of the user-based choice covers single ratings of a neighbour; whole profiles
    would need the span of a similarity, 2, as ss.
    """
    co = recommend.user_co_ratings(r, asked).select("u", "v", F.col("ya").alias("za"), F.col("yb").alias("zb"))
    return largest_change(co, pairs, ["u", "v"], mode)


def truncated(e: DataFrame, budget: PrivacyBudget, grid: DataFrame | None = None) -> DataFrame:
    """Candidates (item, nbr, sim, ss, union_n) with the k-th similarity, the width and the truncated similarity.

    The width is min(kth, 4 k SS / eps2 * ln(k (v - k) / rho)) with SS the item's
    largest sensitivity and v its largest union; logs below 0 count 0. ``grid``: a small
    table of eps2 or k (or both), crossed in, in place of the budget's.
    """
    names = [] if grid is None else grid.columns
    if grid is not None and "k" in names:
        e = e.crossJoin(F.broadcast(grid))
    else:
        e = e.withColumn("k", F.lit(budget.k))
    all_of = Window.partitionBy("item", *(names if "k" in names else []))
    e = e.withColumn("rank", F.row_number().over(all_of.orderBy(F.desc("sim"), "nbr")))
    kth = F.min(F.when(F.col("rank") <= F.col("k"), F.col("sim"))).over(all_of)
    e = e.withColumns({"kth": kth, "ss_max": F.max("ss").over(all_of), "v": F.max("union_n").over(all_of)})
    if grid is not None and "k" not in names:
        e = e.crossJoin(F.broadcast(grid))
    if "eps2" not in names:
        e = e.withColumn("eps2", F.lit(float(budget.eps2)))
    k = F.col("k")
    span = 4.0 * k * F.col("ss_max") / F.col("eps2") * F.greatest(F.lit(0.0), F.ln(k * F.greatest(F.lit(1), F.col("v") - k) / budget.rho))
    e = e.withColumn("w", F.round(F.least(F.col("kth"), span), 9))
    return e.withColumns({"trunc": F.greatest("sim", F.round(F.col("kth") - F.col("w"), 9)), "above": F.col("sim") >= F.round(F.col("kth") - F.col("w"), 9)})


def scored(p: DataFrame, ss: DataFrame, budget: PrivacyBudget, scope: str | None = "tgt", grid: DataFrame | None = None) -> DataFrame:
    """Candidate items of each item, in both directions; ``scope``: both ends in that domain."""
    e = p.join(ss.select("item_a", "item_b", "ss"), ["item_a", "item_b"]).withColumn("union_n", F.col("n_a") + F.col("n_b") - F.col("n_common"))
    e = e.select(F.col("item_a").alias("item"), F.col("item_b").alias("nbr"), F.col("dom_a").alias("dom"), F.col("dom_b").alias("nbr_dom"), "sim", "ss", "union_n").unionByName(
        e.select(F.col("item_b").alias("item"), F.col("item_a").alias("nbr"), F.col("dom_b").alias("dom"), F.col("dom_a").alias("nbr_dom"), "sim", "ss", "union_n")
    )
    if scope:
        e = e.where((F.col("dom") == scope) & (F.col("nbr_dom") == scope))
    return truncated(e, budget, grid)


def scored_meetings(m: DataFrame, budget: PrivacyBudget, grid: DataFrame | None = None) -> DataFrame:
    """``scored`` with sensitivities of the pairs that meet in ``graph.meetings``: a pair's sums lie beside its entries, in the one exchange."""
    w = Window.partitionBy("item", "part", "nbr")
    x = m.withColumns({"dot": F.sum(F.col("za") * F.col("zb")).over(w), "common": F.count("*").over(w)}).withColumn("sim", graph.adjusted_cosine())
    e = change_of(x.withColumn("union_n", F.col("n_a") + F.col("n_b") - F.col("common")), ["item", "part", "nbr"], "exact", "sim", "union_n")
    return truncated(e.select("item", "nbr", "sim", "ss", "union_n"), budget, grid)


def scored_users(pairs: DataFrame, ss: DataFrame, budget: PrivacyBudget, grid: DataFrame | None = None) -> DataFrame:
    """Candidate users of each user, under the names of ``scored``: item is the asked user, nbr the other."""
    e = pairs.join(ss, ["u", "v"])
    return truncated(e.select(F.col("u").alias("item"), F.col("v").alias("nbr"), "sim", "ss", (F.col("n_a") + F.col("n_b") - F.col("common")).alias("union_n")), budget, grid)


def weight() -> Column:
    return F.col("eps2") * F.col("trunc") / (4.0 * F.col("k") * F.greatest(F.col("ss"), F.lit(FLOOR)))


def neighbours(s: DataFrame, seed: str, purpose: str = "nbr") -> DataFrame:
    """k draws without replacement for each item (and each eps2 and k of a grid)."""
    noisy = F.round(weight() + gumbel(seed, F.lit(purpose), F.col("item"), F.col("nbr")), 9)
    w = Window.partitionBy("item", "eps2", "k").orderBy(F.desc("noisy"), "nbr")
    return s.withColumn("noisy", noisy).withColumn("drawn", F.row_number().over(w)).where(F.col("drawn") <= F.col("k")).select("item", "nbr", "sim", "ss", "above", "eps2", "k", F.col("drawn").alias("rank"))


def noisy_neighbours(nbrs: DataFrame, seed: str, purpose: str = "lap") -> DataFrame:
    """One Laplace draw per ordered pair, of scale 2 ss / eps2; used in both sums."""
    noise = laplace(2 * F.greatest(F.col("ss"), F.lit(FLOOR)) / F.col("eps2"), seed, F.lit(purpose), F.col("item"), F.col("nbr"))
    return nbrs.select("item", "nbr", (F.col("sim") + noise).alias("sim"), "eps2", "k", "rank")


def user_neighbours(pairs: DataFrame, ss: DataFrame, budget: PrivacyBudget, seed: str, grid: DataFrame | None = None) -> DataFrame:
    """(u, v, sim, eps2, k, rank): the private choice among users, with noise on the similarities."""
    chosen = neighbours(scored_users(pairs, ss, budget, grid), seed, "user")
    return noisy_users(chosen, seed)


def settings(budget: PrivacyBudget, grid: DataFrame | None) -> list[tuple[float, int]]:
    """(eps2, k) of a small table of either or both, with the budget's in place of what it lacks."""
    rows = [{}] if grid is None else [x.asDict() for x in grid.collect()]
    return [(float(x.get("eps2", budget.eps2)), x.get("k", budget.k)) for x in rows]


def noisy_users(chosen: DataFrame, seed: str) -> DataFrame:
    noisy = noisy_neighbours(chosen, seed, "ulap")
    return noisy.select(F.col("item").alias("u"), F.col("nbr").alias("v"), "sim", "eps2", "k", "rank")


def quality_bounds(s: DataFrame) -> DataFrame:
    """Chosen neighbours should lie over ``lower``; items over ``upper`` should be chosen."""
    return s.groupBy("item").agg(F.max("kth").alias("kth"), F.max("w").alias("w")).select("item", (F.round(F.col("kth") - F.col("w"), 6) + F.lit(0.0)).alias("lower"), (F.round(F.col("kth") + F.col("w"), 6) + F.lit(0.0)).alias("upper"))


def neighbour_quality(s: DataFrame, chosen: DataFrame) -> DataFrame:
    """Shares over all items: of chosen neighbours over the lower bound, and of items over the upper bound that were chosen."""
    m = s.join(chosen.select("item", "nbr", F.lit(1).alias("hit")), ["item", "nbr"], "left")
    over = F.col("sim") > F.round(F.col("kth") + F.col("w"), 9)
    return m.agg(
        F.count_if(F.col("hit").isNotNull()).alias("n_chosen"), F.count_if(F.col("hit").isNotNull() & F.col("above")).alias("n_chosen_above"),
        F.count_if(over).alias("n_sure"), F.count_if(over & F.col("hit").isNotNull()).alias("n_sure_chosen"),
    )
