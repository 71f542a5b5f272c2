"""Paths over the six layers, and path similarity.

A path is a row of fixed width: sums of agreement-weighted similarity and of
agreement, and the product of normalised agreements. These join up at any
inner vertex, so the nine templates are source part, crossing edge and target
part, each of at most two hops.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window, functions as F

from ..sources.stages import Pick
from .graph import rounded

ACC = ["hops", "acc_ws", "acc_w", "cert"]


def edge_rows(e: DataFrame) -> DataFrame:
    return e.select(F.col("item").alias("head"), F.col("nbr").alias("tail"), "dom", "nbr_dom", "tier", "nbr_tier", F.lit(1).alias("hops"), (F.col("agree") * F.col("sim")).alias("acc_ws"), F.col("agree").cast("double").alias("acc_w"), F.col("agree_norm").alias("cert"))


def joined(a: DataFrame, b: DataFrame) -> DataFrame:
    """Paths a (head, tail, trail) followed by paths b that start at a's tail."""
    y = b.select(F.col("head").alias("tail"), F.col("tail").alias("end"), *(F.col(c).alias(f"b_{c}") for c in ACC), F.col("trail").alias("b_trail"))
    return a.join(y, "tail").select("head", F.col("end").alias("tail"), (F.col("hops") + F.col("b_hops")).alias("hops"), (F.col("acc_ws") + F.col("b_acc_ws")).alias("acc_ws"), (F.col("acc_w") + F.col("b_acc_w")).alias("acc_w"), (F.col("cert") * F.col("b_cert")).alias("cert"), F.concat("trail", F.slice("b_trail", 2, 9)).alias("trail"))


def start(items: DataFrame) -> DataFrame:
    """Paths without hops."""
    return items.select(F.col("item").alias("head"), F.col("item").alias("tail"), F.lit(0).alias("hops"), F.lit(0.0).alias("acc_ws"), F.lit(0.0).alias("acc_w"), F.lit(1.0).alias("cert"), F.array("item").alias("trail"))


def hop(e: DataFrame, dom: str, nbr_dom: str, tier: str, nbr_tier: str) -> DataFrame:
    at = (F.col("dom") == dom) & (F.col("nbr_dom") == nbr_dom) & (F.col("tier") == tier) & (F.col("nbr_tier") == nbr_tier)
    return edge_rows(e).where(at).select("head", "tail", *ACC, F.array("head", "tail").alias("trail"))


def source_parts(e: DataFrame, t: DataFrame, src: str) -> DataFrame:
    """From any source item to a bridge item of its domain."""
    nb = hop(e, src, src, "NB", "BB")
    return start(t.where((F.col("domain") == src) & (F.col("tier") == "BB"))).unionByName(nb).unionByName(joined(hop(e, src, src, "NN", "NB"), nb))


def target_parts(e: DataFrame, t: DataFrame, tgt: str) -> DataFrame:
    nb = hop(e, tgt, tgt, "BB", "NB")
    return start(t.where((F.col("domain") == tgt) & (F.col("tier") == "BB"))).unionByName(nb).unionByName(joined(nb, hop(e, tgt, tgt, "NB", "NN")))


def enumerate_paths(e: DataFrame, t: DataFrame, src: str = "src", tgt: str = "tgt", max_hops: int = 5, trails: bool = False) -> DataFrame:
    """head, tail, hops, acc_ws, acc_w, cert of every path from source to target; its items with ``trails``."""
    cross = hop(e, src, tgt, "BB", "BB")
    p = joined(joined(source_parts(e, t, src), cross), target_parts(e, t, tgt)).where(F.col("hops") <= max_hops)
    return p if trails else p.drop("trail")


def score() -> Column:
    return F.col("acc_ws") / F.col("acc_w")


def weighted_score() -> Column:
    """The mean score of paths, by certainty."""
    return F.sum(F.col("cert") * F.col("acc_ws") / F.col("acc_w")) / F.sum("cert")


def aggregated(paths: DataFrame, weighted: bool = True) -> DataFrame:
    """Path similarity of each pair: the mean of path scores by certainty, or the plain mean."""
    value = weighted_score() if weighted else F.avg(score())
    g = paths.where("cert > 0").groupBy(F.col("head").alias("src_item"), F.col("tail").alias("tgt_item"))
    return g.agg(rounded(value).alias("path_sim"), F.sum("cert").alias("cert_total"), F.count("*").alias("n_paths"))


def with_direct(cross_sim: DataFrame, p: DataFrame, src: str = "src", pick: Pick | None = None) -> DataFrame:
    """A pair with an edge of its own keeps the edge's similarity. ``pick``: only source items of a slice."""
    d = p.where("dom_a <> dom_b")
    swap = F.col("dom_a") != src
    direct = d.select(F.when(swap, F.col("item_b")).otherwise(F.col("item_a")).alias("src_item"), F.when(swap, F.col("item_a")).otherwise(F.col("item_b")).alias("tgt_item"), F.col("sim").alias("direct_sim"))
    if pick:
        cross_sim, direct = cross_sim.where(pick("src_item")), direct.where(pick("src_item"))
    j = cross_sim.join(direct, ["src_item", "tgt_item"], "full_outer")
    return j.select("src_item", "tgt_item", F.coalesce("direct_sim", "path_sim").alias("path_sim"), F.coalesce("cert_total", F.lit(0.0)).alias("cert_total"), F.coalesce("n_paths", F.lit(0)).alias("n_paths"), F.col("direct_sim").isNotNull().alias("direct"))


def cut_parts(parts: DataFrame, k: int) -> DataFrame:
    """The staged form's cut: parts between the same ends become one virtual edge, and a head keeps its k best tails.

    A virtual edge's similarity is the path similarity, its agreement the
    certainty-weighted mean of the paths' agreement, its certainty the largest.
    """
    flat = parts.where("hops = 0")
    merged = parts.where("hops > 0 and cert > 0").groupBy("head", "tail").agg(F.max("hops").alias("hops"), weighted_score().alias("sim"), (F.sum(F.col("cert") * F.col("acc_w")) / F.sum("cert")).alias("acc_w"), F.max("cert").alias("cert"))
    w = Window.partitionBy("head").orderBy(F.desc(rounded(F.col("sim"))), "tail")
    best = merged.withColumn("r", F.row_number().over(w)).where(F.col("r") <= k)
    return flat.unionByName(best.select("head", "tail", "hops", (F.col("sim") * F.col("acc_w")).alias("acc_ws"), "acc_w", "cert", F.array("head", "tail").alias("trail")))


def turned(parts: DataFrame) -> DataFrame:
    return parts.select(F.col("tail").alias("head"), F.col("head").alias("tail"), *ACC, F.reverse("trail").alias("trail"))


def staged(e: DataFrame, t: DataFrame, k: int, src: str = "src", tgt: str = "tgt", far: bool = False) -> DataFrame:
    """Extend inside each domain, cut to k, then cross: rows per stage stay within k per item.

    ``far``: without paths that are a crossing edge alone. Their pairs have an edge of their own, which
    stands in place of any path, and all other pairs keep all their paths.
    """
    a = cut_parts(source_parts(e, t, src), k)
    b = turned(cut_parts(turned(target_parts(e, t, tgt)), k))
    cross = hop(e, src, tgt, "BB", "BB")
    if far:
        return aggregated(joined(joined(a.where("hops > 0"), cross), b).unionByName(joined(cross, b.where("hops > 0"))))
    return aggregated(joined(joined(a, cross), b))


def beam(e: DataFrame, t: DataFrame, width: int, src: str = "src", tgt: str = "tgt") -> DataFrame:
    """Keep the ``width`` most certain partial paths of each (head, tail), and bound the error.

    Scores lie in [-1, 1], so leaving out certainty D beside K changes a value by at most 2 D / (K + D).
    """
    w = Window.partitionBy("head", "tail")

    def best(p: DataFrame) -> tuple[DataFrame, DataFrame]:
        ranked = p.withColumn("r", F.row_number().over(w.orderBy(F.desc(F.round("cert", 12)), "trail")))
        lost = ranked.where(F.col("r") > width).groupBy("head", "tail").agg(F.sum("cert").alias("lost"))
        return ranked.where(F.col("r") <= width).drop("r"), lost

    ends = target_parts(e, t, tgt)
    left, lost_left = best(joined(source_parts(e, t, src), hop(e, src, tgt, "BB", "BB")))
    kept, lost_here = best(joined(left, ends))
    # What the first cut lost is lost for every path that would have gone on from there.
    onward = lost_left.join(ends.select(F.col("head").alias("tail"), F.col("tail").alias("end"), "cert"), "tail").select("head", F.col("end").alias("tail"), (F.col("lost") * F.col("cert")).alias("lost"))
    lost = onward.unionByName(lost_here).groupBy("head", "tail").agg(F.sum("lost").alias("lost"))
    sums = kept.where("cert > 0").groupBy("head", "tail").agg((F.sum(F.col("cert") * score()) / F.sum("cert")).alias("path_sim"), F.sum("cert").alias("cert"), F.count("*").alias("n_paths"))
    x = sums.join(lost, ["head", "tail"], "left").withColumn("lost", F.coalesce("lost", F.lit(0.0)))
    return x.select(F.col("head").alias("src_item"), F.col("tail").alias("tgt_item"), "path_sim", "n_paths", (2 * F.col("lost") / (F.col("cert") + F.col("lost"))).alias("error_bound"))
