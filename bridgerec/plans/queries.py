"""Registered queries: one per method, variant, baseline, measure, workload or operator.

Numbers leave rounded to six digits. Queries over the layered view take all six
tiers; accuracy queries take the dense view with a cold-start split.
"""

from __future__ import annotations

import itertools
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, functions as F

from ..operators import evaluate, graph, ops, paths, private, profiles, recommend
from ..sources import ratings
from ..sources.stages import materialise, table
from . import op_queries, workloads
from .worlds import K_DENSE, K_LAYERED, SEED, World, layered

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
BUDGET = private.PrivacyBudget(eps=0.3, eps2=0.8, k=K_LAYERED)


def out(df: DataFrame, *cols: str) -> DataFrame:
    """The named columns (all by default); doubles to six digits, without negative zero."""
    kinds = dict(df.dtypes)
    return df.select(*(graph.rounded(F.col(c), 6).alias(c) if kinds[c] == "double" else F.col(c) for c in (cols or df.columns)))


def query(f: Query) -> Query:
    QUERIES[f.__name__] = f
    return f


def on_layered(name: str, f: Callable[[World], DataFrame], *cols: str) -> None:
    QUERIES[name] = lambda spark, sf_dir: out(f(layered(spark, sf_dir)), *cols)


EDGE = ["item", "nbr", "dom", "nbr_dom", "tier", "nbr_tier", "sim", "agree", "agree_norm"]
PAIR = ["item_a", "item_b", "dom_a", "dom_b"]
on_layered("user_means", lambda w: graph.user_stats(w.r))
on_layered("item_means", lambda w: w.stats.drop("raw_norm", "load"))
on_layered("pair_stats", lambda w: w.pairs, *PAIR, "dot", "n_common", "agree")
on_layered("adjusted_cosine", lambda w: w.pairs, *PAIR, "sim")
on_layered("cosine_items", lambda w: w.pairs.withColumn("sim", graph.cosine()), *PAIR, "sim")
on_layered("pearson_items", lambda w: w.pairs.withColumn("sim", graph.pearson()), *PAIR, "sim")
on_layered("homogeneous_pairs", lambda w: graph.split_by_domain(w.pairs)[0], "item_a", "item_b", "dom_a", "sim")
on_layered("heterogeneous_pairs", lambda w: graph.split_by_domain(w.pairs)[1], *PAIR, "sim")
on_layered("agreement", lambda w: w.pairs, "item_a", "item_b", "agree")
on_layered("agreement_norm", lambda w: w.pairs, "item_a", "item_b", "agree", "agree_norm")
on_layered("bridge_items", lambda w: graph.bridges(w.pairs))
on_layered("item_tiers", lambda w: w.tiers)
on_layered("tier_counts", lambda w: w.tiers.groupBy("domain", "tier").agg(F.count("*").alias("n_items")))
on_layered("pruned_edges", lambda w: w.edges, *EDGE)
on_layered("pruned_edges_either", lambda w: graph.top_k_by_tier(w.pairs, w.tiers, w.k, "either"), *EDGE)
on_layered("pruned_edges_mutual", lambda w: graph.top_k_by_tier(w.pairs, w.tiers, w.k, "both"), *EDGE)


def templated(w: World, head: str, tail: str) -> DataFrame:
    t = w.tiers.select("item", "tier")
    return w.paths.join(t.select(F.col("item").alias("head"), F.col("tier").alias("ht")), "head").join(t.select(F.col("item").alias("tail"), F.col("tier").alias("tt")), "tail").where((F.col("ht") == head) & (F.col("tt") == tail))


PATH = ["head", "tail", "hops", "score", "cert"]
on_layered("paths_bb_bb", lambda w: templated(w, "BB", "BB").withColumn("score", paths.score()), *PATH)
on_layered("paths_nb_bb", lambda w: templated(w, "NB", "BB").withColumn("score", paths.score()), *PATH)
on_layered("paths_all", lambda w: w.paths.withColumn("trail", F.concat_ws(">", F.transform("trail", lambda x: x.cast("string")))), "head", "tail", "hops", "trail")
on_layered("path_scores", lambda w: w.paths.withColumn("score", paths.score()).withColumn("trail", F.concat_ws(">", F.transform("trail", lambda x: x.cast("string")))), "trail", "score", "cert")
on_layered("path_sim", lambda w: w.path_sims)
on_layered("path_sim_direct", lambda w: w.cross)
on_layered("path_sim_unweighted", lambda w: paths.aggregated(w.paths, weighted=False), "src_item", "tgt_item", "path_sim", "n_paths")
on_layered("path_sim_staged", lambda w: paths.staged(w.edges, w.tiers, w.k))
on_layered("intra_domain_ext", lambda w: paths.cut_parts(paths.source_parts(w.edges, w.tiers, "src"), w.k).where("hops > 0").withColumn("sim", paths.score()), "head", "tail", "hops", "sim", "cert")
on_layered("path_sim_beam", lambda w: paths.beam(w.edges, w.tiers, 3))


@query
def path_sim_all_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every ordered pair of domains that the view has."""
    w, out_ = layered(spark, sf_dir), None
    domains = [x["domain"] for x in w.tiers.select("domain").distinct().orderBy("domain").collect()]
    for src, tgt in itertools.permutations(domains, 2):
        one = paths.aggregated(paths.enumerate_paths(w.edges, w.tiers, src, tgt)).withColumn("direction", F.lit(f"{src}>{tgt}"))
        out_ = one if out_ is None else out_.unionByName(one)
    return out(out_)


on_layered("user_neighbours", lambda w: recommend.nearest_users(recommend.user_similarities(w.r), w.k), "u", "v", "sim", "rank")


def user_cf(w: World, fill: str) -> DataFrame:
    return recommend.user_predict(recommend.nearest_users(recommend.user_similarities(w.r), w.k), w.r, fill)


PRED = ["user", "item", "pred", "support", "fallback"]
on_layered("user_cf_predict", lambda w: user_cf(w, "skip"), *PRED)
on_layered("user_cf_predict_filled", lambda w: user_cf(w, "item_mean"), *PRED)
on_layered("item_neighbours", lambda w: recommend.item_neighbours(w.pairs, w.k))


def item_cf(w: World, fill: str = "skip", alpha: float | None = None) -> DataFrame:
    return recommend.item_predict(w.nbrs, w.target, w.stats, fill, alpha)


on_layered("item_cf_predict", item_cf, *PRED)
on_layered("item_cf_predict_filled", lambda w: item_cf(w, "item_mean"), *PRED)
on_layered("temporal_predict", lambda w: item_cf(w, alpha=0.1), *PRED)
on_layered("top_n_unseen", lambda w: recommend.top_n(item_cf(w), w.r, 10), "user", "item", "pred", "rank")
on_layered("best_replacement", lambda w: w.mapping)
on_layered("top_m_replacements", lambda w: profiles.best(w.cross, 3))
on_layered("unmapped_items", lambda w: profiles.unmapped(w.tiers, w.mapping))
on_layered("private_replacement", lambda w: profiles.private(w.cross, BUDGET.eps, SEED), "src_item", "tgt_item", "path_sim")
on_layered("replacement_probs", lambda w: profiles.private_probs(w.cross, BUDGET.eps))
on_layered("private_replacement_cdf", lambda w: profiles.private(w.cross, BUDGET.eps, SEED, "cdf"), "src_item", "tgt_item", "path_sim")
on_layered("mapped_profile", lambda w: w.profile)
on_layered("mapped_profile_latest", lambda w: profiles.mapped(w.r, w.mapping, collision="latest"))
on_layered("mapped_profile_appended", lambda w: profiles.with_native(w.profile, w.r))
on_layered("mapped_profile_private", lambda w: profiles.mapped(w.r, profiles.private(w.cross, BUDGET.eps, SEED)))
on_layered("sensitivity", lambda w: private.sensitivity(w.r, w.pairs, "printed"))
on_layered("sensitivity_exact", lambda w: w.ss)


def scored(w: World) -> DataFrame:
    return private.scored(w.pairs, w.ss, BUDGET)


on_layered("truncation_width", lambda w: scored(w).groupBy("item").agg(F.max("kth").alias("kth"), F.max("w").alias("w")))
on_layered("truncated_sim", scored, "item", "nbr", "sim", "trunc")
on_layered("neighbour_classes", scored, "item", "nbr", "above")
on_layered("quality_bounds", lambda w: private.quality_bounds(scored(w)))
on_layered("private_neighbours", lambda w: private.neighbours(scored(w), SEED), "item", "nbr", "above", "rank")
on_layered("neighbour_quality", lambda w: private.neighbour_quality(scored(w), private.neighbours(scored(w), SEED)))


def private_nbrs(w: World) -> DataFrame:
    return w.private_nbrs(BUDGET)


def private_users(w: World, f: Callable[..., DataFrame]) -> DataFrame:
    pairs = materialise(recommend.user_pairs(w.r), "user-pairs")
    return f(pairs, private.user_sensitivity(w.r, pairs))


USER_BUDGET = private.PrivacyBudget(*workloads.USER_BUDGET, k=K_LAYERED)
on_layered("user_sensitivity", lambda w: private_users(w, lambda p, ss: ss))
on_layered("private_user_neighbours", lambda w: private_users(w, lambda p, ss: private.user_neighbours(p, ss, USER_BUDGET, SEED)), "u", "v", "sim", "rank")
on_layered("mapping_completed", lambda w: profiles.complete(w.mapping, w.stats, "popular"))
on_layered("private_item_pred", lambda w: recommend.item_predict(private_nbrs(w), w.target, w.stats), *PRED)
on_layered("private_temporal_pred", lambda w: recommend.item_predict(private_nbrs(w), w.target, w.stats, alpha=0.1), *PRED)
on_layered("hetero_gain", lambda w: workloads.edge_gain(w, (K_LAYERED, K_DENSE)))
on_layered("stage_counts", lambda w: workloads.stage_counts(w))


@query
def empirical_privacy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The largest log ratio of stand-in probabilities when one straddler leaves, where candidate sets agree."""
    w = layered(spark, sf_dir)
    gone = w.r.groupBy("user").agg(F.count_distinct("domain").alias("d")).where("d > 1").agg(F.min("user").alias("user"))
    w2 = World(w.r.join(F.broadcast(gone), "user", "left_anti"), w.k)
    a, b = (profiles.private_probs(x.cross, BUDGET.eps).select("src_item", "tgt_item", "prob") for x in (w, w2))
    j = a.join(b.withColumnRenamed("prob", "prob2"), ["src_item", "tgt_item"], "full_outer").groupBy("src_item").agg(F.max(F.abs(F.ln(F.col("prob") / F.col("prob2")))).alias("ratio"), F.bool_or(F.col("prob").isNull() | F.col("prob2").isNull()).alias("differs"))
    return out(j.agg(F.count("*").alias("n_items"), F.count_if("differs").alias("n_set_differs"), F.max(F.when(~F.col("differs"), F.col("ratio"))).alias("max_log_ratio")))


METHOD_SQL = """
    SELECT t.tier, count(DISTINCT c.src_item) AS n_items, count(*) AS n_pairs, round(avg(c.path_sim), 6) + 0.0 AS mean_sim, count(DISTINCT p.user) AS n_users, count(DISTINCT m.tgt_item) AS n_standins, max(r.stars) AS top
    FROM cross_sim c JOIN tiers t ON t.item = c.src_item JOIN mapping m ON m.src_item = c.src_item JOIN profiles p ON p.item = m.tgt_item JOIN ratings r ON r.item = c.src_item
    WHERE c.src_item IN (SELECT item_a FROM pair_edges UNION SELECT item_b FROM pair_edges) GROUP BY t.tier"""


@query
def op_sql_methods(spark: SparkSession, sf_dir: str) -> DataFrame:
    """SQL over the methods' views."""
    ops.register_methods(layered(spark, sf_dir))
    return spark.sql(METHOD_SQL)


# Dense view, cold start: engines, baselines, measures.
QUERIES |= {n: (lambda spark, sf_dir, f=f: out(f(spark, sf_dir))) for n, f in workloads.QUERIES.items()}
QUERIES |= op_queries.QUERIES


@query
def split_cold_start(spark: SparkSession, sf_dir: str) -> DataFrame:
    return evaluate.cold_start(ratings.dense(spark, sf_dir)).select("user", "item", "stars", "part")


@query
def split_sparse(spark: SparkSession, sf_dir: str) -> DataFrame:
    return evaluate.sparse(ratings.dense(spark, sf_dir), 3).select("user", "item", "stars", "part")


@query
def genre_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return evaluate.genre_counts(table(spark, sf_dir, "part"))


@query
def genre_split(spark: SparkSession, sf_dir: str) -> DataFrame:
    return evaluate.genre_split(table(spark, sf_dir, "part"))


@query
def lookup_items(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = layered(spark, sf_dir)
    return out(evaluate.lookup(table(spark, sf_dir, "part"), w.pairs, w.cross, "red"))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Path similarities with direct edges kept: the table that every recommender starts from."""
    return QUERIES["path_sim_direct"](spark, sf_dir)
