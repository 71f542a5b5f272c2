"""Experiment workloads: report rows of method, setting, n_pred, coverage and mae. Sweeps over scalars are data in one plan."""

from __future__ import annotations

from pyspark.ml.recommendation import ALS
from pyspark.sql import DataFrame, SparkSession, functions as F

from ..operators import evaluate, graph, paths, private, recommend
from ..sources import ratings
from ..sources.stages import materialise, release, table
from .worlds import K_DENSE, World, cold, sparse

ALPHAS = (0.0, 0.02, 0.05, 0.1, 0.15, 0.2)
KS = (10, 25, 50, 75, 100)
EPSILONS = (0.1, 0.3, 0.6, 0.8, 1.0, 1000.0)
SHARES = (20, 40, 60, 80, 100)
AUX = (0, 1, 2, 3, 4, 5, 6)


def edge_gain(w: World, ks: tuple[int, ...]) -> DataFrame:
    """Cross-domain similarities: by direct edges, and by paths for each k."""
    direct = w.pairs.where("dom_a <> dom_b").agg(F.count("*").alias("n_direct"))
    rows = None
    for k in ks:
        edges = graph.top_k_by_tier(w.pairs, w.tiers, k)
        cross = paths.with_direct(paths.aggregated(paths.enumerate_paths(edges, w.tiers, w.src, w.tgt)), w.pairs, w.src)
        x = direct.crossJoin(cross.agg(F.count("*").alias("n_with_paths"))).select(F.lit(k).alias("k"), "n_direct", "n_with_paths")
        rows = x if rows is None else rows.unionByName(x)
    return rows


def stage_counts(w: World) -> DataFrame:
    items = w.tiers.agg(F.count("*").alias("n_items"))
    each = [w.pairs.agg(F.count("*").alias("n_pairs")), w.edges.agg(F.count("*").alias("n_edges_kept")), paths.enumerate_paths(w.edges, w.tiers, w.src, w.tgt).agg(F.count("*").alias("n_paths"))]
    for e in each:
        items = items.crossJoin(e)
    return items.withColumn("edge_limit", 2 * w.k * F.col("n_items"))


def als(train: DataFrame, hidden: DataFrame, rank: int = 8) -> DataFrame:
    """Matrix factorisation with a fixed seed; NaN where a user or item is unknown counts as no prediction."""
    m = ALS(rank=rank, maxIter=5, regParam=0.1, userCol="user", itemCol="item", ratingCol="stars", coldStartStrategy="nan", seed=7)
    x = train.select(F.col("user").cast("int").alias("user"), F.col("item").cast("int").alias("item"), F.col("stars").cast("float").alias("stars"))
    p = m.fit(x).transform(hidden.select(F.col("user").cast("int").alias("user"), F.col("item").cast("int").alias("item")))
    return p.select("user", "item", F.when(~F.isnan("prediction"), F.col("prediction").cast("double")).alias("pred"), F.lit(None).cast("string").alias("fallback"))


def item_average(w: World, hidden: DataFrame) -> DataFrame:
    return hidden.select("user", "item").join(w.stats.select("item", F.col("mean").alias("pred")), "item").withColumn("fallback", F.lit(None).cast("string"))


def user_average(w: World, hidden: DataFrame) -> DataFrame:
    return hidden.select("user", "item").join(w.r.groupBy("user").agg(F.avg("stars").alias("pred")), "user").withColumn("fallback", F.lit(None).cast("string"))


def linked_knn(w: World, users: DataFrame, wanted: DataFrame | None = None) -> DataFrame:
    return w.predicted(w.all_nbrs_of, w.r.join(users, "user", "left_semi"), wanted)


def single_knn(w: World, users: DataFrame, wanted: DataFrame | None = None) -> DataFrame:
    return w.predicted(lambda pick: w.nbrs.where(pick("item")), w.target.join(users, "user", "left_semi"), wanted)


def merged_user(w: World, users: DataFrame, wanted: DataFrame | None = None) -> DataFrame:
    target = w.target
    sims = recommend.merged_similarities(w.r, users).join(target.select(F.col("user").alias("v")).distinct(), "v", "left_semi")
    return recommend.user_predict(recommend.nearest_users(sims, w.k), target, own=w.r, wanted=wanted)


#: The private engines' budgets: the settings that the published study chose.
ITEM_BUDGET, USER_BUDGET = (0.3, 0.8), (0.6, 0.3)
METHODS = {
    "plain_item_pred": lambda w, u, h: w.item_pred(u, wanted=h),
    "plain_user_pred": lambda w, u, h: w.user_pred(u, wanted=h),
    "private_item_engine": lambda w, u, h: w.private_item_pred(u, private.PrivacyBudget(*ITEM_BUDGET, k=w.k), wanted=h),
    "private_user_engine": lambda w, u, h: w.private_user_pred(u, private.PrivacyBudget(*USER_BUDGET, k=w.k), wanted=h),
    "base_item_avg": lambda w, u, h: item_average(w, h),
    "base_user_avg": lambda w, u, h: user_average(w, h),
    "base_item_knn_linked": lambda w, u, h: linked_knn(w, u, h),
    "base_item_knn_single": lambda w, u, h: single_knn(w, u, h),
    "base_remote_user": lambda w, u, h: w.remote_pred(u, h),
    "base_merged_user": lambda w, u, h: merged_user(w, u, h),
    "base_als": lambda w, u, h: als(w.r, h),
    "als_on_mapped": lambda w, u, h: als(w.asked_profile(u).select("user", "item", "stars").unionByName(w.target.join(u, "user", "left_anti").select("user", "item", "stars")), h),
}
#: Methods without random draws or iterative fits: SQL can repeat their report.
EXACT = ("plain_item_pred", "base_item_avg", "base_user_avg", "base_item_knn_linked", "base_remote_user")


def report(w: World, users: DataFrame, hidden: DataFrame, names: list[str] | tuple[str, ...]) -> DataFrame:
    rows, w.draws = None, tuple(eps for n, (eps, _) in (("private_item_engine", ITEM_BUDGET), ("private_user_engine", USER_BUDGET)) if n in names)
    for n in names:
        x = materialise(evaluate.errors(METHODS[n](w, users, hidden), hidden, w.stats).select(F.lit(n).alias("method"), "n_pred", "coverage", "mae"), "report")
        w.tidy()
        rows = x if rows is None else rows.unionByName(x)
    return rows


def predictions(name: str, aux: int | None = None):
    """A method's predictions of the hidden ratings: cold start, or with ``aux`` target ratings left visible."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        w, users, hidden = cold(spark, sf_dir) if aux is None else sparse(ratings.dense(spark, sf_dir), aux)
        p = METHODS[name](w, users, hidden)
        return hidden.select("user", "item").join(p, ["user", "item"]).select("user", "item", "pred", "fallback")

    return run


def values(spark: SparkSession, **lists: tuple) -> DataFrame:
    """Every combination of a sweep's values, as a table made from literals."""
    out = spark.range(1).select()
    for name, v in lists.items():
        out = out.select("*", F.explode(F.array(*map(F.lit, v))).alias(name))
    return out


def mae_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    return report(*cold(spark, sf_dir), EXACT)


def mae_report_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    return report(*cold(spark, sf_dir), list(METHODS))


def coverage(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mae_report(spark, sf_dir).select("method", "coverage")


def mae_by_alpha(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The item-based engines, plain and private; one join each, as the decay rates are a column of the profile."""
    w, users, hidden = cold(spark, sf_dir)
    rates, budget = values(spark, alpha=ALPHAS), private.PrivacyBudget(*ITEM_BUDGET, k=w.k)
    rows, w.draws = None, (budget.eps,)
    plain, drawn = w.nbrs_of, lambda pick: w.private_nbrs_of(pick, budget).select("item", "nbr", "sim")
    for name, nbrs, prof in (("plain_item_pred", plain, w.asked_profile(users)), ("private_item_engine", drawn, w.private_profile(users, budget.eps))):
        p = w.predicted(nbrs, prof.crossJoin(F.broadcast(rates)), hidden, by=("alpha",))
        x = materialise(evaluate.errors(p, hidden, w.stats, rates).select(F.lit(name).alias("method"), "alpha", "n_pred", "coverage", "mae"), "report")
        rows = x if rows is None else rows.unionByName(x)
    return rows


def by_k(spark: SparkSession, sf_dir: str, src: str, tgt: str) -> DataFrame:
    """Engines and competitors; k is data: neighbour tables are ranked once and cut by the sweep's values."""
    w, users, hidden = cold(spark, sf_dir, max(KS), src=src, tgt=tgt)
    w.draws = (ITEM_BUDGET[0], USER_BUDGET[0])
    ks, prof = values(spark, k=KS), materialise(w.asked_profile(users), "asked")
    cut = lambda nbrs: nbrs.crossJoin(F.broadcast(ks)).where(F.col("rank") <= F.col("k"))
    item = lambda of, p: w.predicted(of, p, hidden, by=("k",))
    source, budget = w.r.where(F.col("domain") == src), private.PrivacyBudget(*ITEM_BUDGET)
    user = lambda crowd, r, own: recommend.user_predict(cut(crowd.nearest(max(KS))), r, own=own, by=("k",), wanted=hidden, short=w.short)

    def plain_user() -> DataFrame:
        both = w.crowd(w.among(users, prof), users)
        return user(both, both.y, prof)

    each = {
        "plain_item_pred": lambda: item(lambda pick: cut(w.nbrs_of(pick)), prof),
        "private_item_engine": lambda: item(lambda pick: w.private_nbrs_of(pick, budget, ks), w.private_profile(users, ITEM_BUDGET[0])),
        "plain_user_pred": plain_user,
        "private_user_engine": lambda: w.private_user_pred(users, private.PrivacyBudget(*USER_BUDGET), wanted=hidden, grid=ks, by=("k",)),
        "base_item_knn_linked": lambda: item(lambda pick: cut(w.all_nbrs_of(pick)), w.r.join(users, "user", "left_semi")),
        "base_remote_user": lambda: user(w.crowd(source, users, w.target.select("user").distinct()), w.target, source),
        "base_item_avg": lambda: item_average(w, hidden).crossJoin(F.broadcast(ks)),
    }
    rows = None
    for name, p in each.items():
        x = materialise(evaluate.errors(p(), hidden, w.stats, ks).select(F.lit(f"{src}>{tgt}").alias("direction"), F.lit(name).alias("method"), "k", "n_pred", "coverage", "mae"), "report")
        w.tidy()
        rows = x if rows is None else rows.unionByName(x)
    w.release()
    release(prof)
    return rows


def mae_by_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Neighbours of the recommender, both directions; the paths keep the largest k."""
    return by_k(spark, sf_dir, "src", "tgt").unionByName(by_k(spark, sf_dir, "tgt", "src"))


OVERLAP_METHODS = ("plain_item_pred", "plain_user_pred", "private_item_engine", "private_user_engine", "base_item_knn_linked", "base_remote_user")


def mae_by_overlap(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nested shares of the training straddlers; everything is rebuilt for each, as each has other training ratings."""
    split, rows = materialise(evaluate.cold_start(ratings.dense(spark, sf_dir)), "split"), None
    hidden = split.where("part = 'hidden'")
    users, train = hidden.select("user").distinct(), split.where("part = 'train'").drop("part")
    keep = F.pmod(F.floor(F.col("user") / 25), F.lit(5)) * 20 + 20
    joint = evaluate.straddlers(train).withColumn("joint", F.lit(True))
    for share in SHARES:
        part = train.join(joint, "user", "left").where(F.col("joint").isNull() | (keep <= share)).drop("joint")
        w = World(part, K_DENSE, staged=True)
        x = report(w, users, hidden, OVERLAP_METHODS).withColumn("share", F.lit(share))
        w.release()
        rows = x if rows is None else rows.unionByName(x)
    return rows


SIZE_METHODS = ("plain_item_pred", "plain_user_pred", "private_item_engine", "base_item_knn_linked", "base_item_knn_single")


def mae_by_profile_size(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Target ratings left visible, for users with at least ten in each domain."""
    r, rows = materialise(ratings.dense(spark, sf_dir), "dense"), None
    for aux in AUX:
        w, users, hidden = sparse(r, aux)
        x = report(w, users, hidden, SIZE_METHODS).withColumn("aux", F.lit(aux))
        w.release()
        rows = x if rows is None else rows.unionByName(x)
    return rows


def mae_by_budget_item(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The whole grid in one plan: eps is a column of the profiles, eps2 one of the neighbours."""
    w, users, hidden = cold(spark, sf_dir)
    prof = w.private_profile(users, values(spark, eps=EPSILONS))
    nbrs = lambda pick: w.private_nbrs_of(pick, private.PrivacyBudget(k=w.k), values(spark, eps2=EPSILONS)).select("item", "nbr", "sim", "eps2")
    grid = values(spark, eps=EPSILONS, eps2=EPSILONS)
    return evaluate.errors(w.predicted(nbrs, prof, hidden, by=("eps", "eps2")), hidden, w.stats, grid)


def mae_by_budget_user(spark: SparkSession, sf_dir: str) -> DataFrame:
    """eps2 is data; each eps has a plan of its own, as users' profiles, and so all similarities, depend on it. Stand-ins are drawn for all eps at once."""
    w, users, hidden = cold(spark, sf_dir)
    grid, rows = values(spark, eps2=EPSILONS), None
    profiles = materialise(w.private_profile(users, values(spark, eps=EPSILONS)), "private-profiles")
    w.tidy()
    for eps in EPSILONS:
        own = profiles.where(F.col("eps") == eps).drop("eps")
        p = w.private_user_pred(users, private.PrivacyBudget(eps, 1.0, k=w.k), wanted=hidden, grid=grid, by=("eps2",), own=own)
        x = materialise(evaluate.errors(p, hidden, w.stats, grid).select(F.lit(eps).alias("eps"), "eps2", "n_pred", "coverage", "mae"), "report")
        w.tidy()
        rows = x if rows is None else rows.unionByName(x)
    return rows


def pair_costs(r: DataFrame) -> DataFrame:
    """What the two neighbourhoods cost: users, items, ratings, and co-rating rows of item pairs and of user pairs."""
    half = F.col("n") * (F.col("n") - 1) / 2
    users = r.groupBy("user").agg(F.count("*").alias("n")).agg(F.count("*").alias("n_users"), F.sum("n").alias("n_ratings"), F.sum(half).cast("long").alias("item_pair_rows"))
    items = r.groupBy("item").agg(F.count("*").alias("n")).agg(F.count("*").alias("n_items"), F.sum(half).cast("long").alias("user_pair_rows"))
    return users.crossJoin(items)


def cost_user_vs_item(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All ratings; many users on few items; few users on many items. The smaller side's pairs are the cheaper ones to keep."""
    r, rows = materialise(ratings.dense(spark, sf_dir), "dense"), None
    for name, part in (("all", r), ("few items", r.where("item % 20 = 0")), ("few users", r.where("user % 20 = 0"))):
        x = pair_costs(part).select(F.lit(name).alias("setting"), "n_users", "n_items", "n_ratings", "item_pair_rows", "user_pair_rows")
        rows = x if rows is None else rows.unionByName(x)
    return rows


def mae_homogeneous(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One domain made two by genres: plain engine, private engine, matrix factorisation."""
    sub = evaluate.genre_split(table(spark, sf_dir, "part"))
    r = ratings.ratings(spark, sf_dir).drop("domain").join(sub, "item")
    hide = ((F.col("user") % 5 != 0) & (((F.col("user") % 2 == 1) & (F.col("domain") == "src")) | ((F.col("user") % 2 == 0) & (F.col("domain") == "tgt")))) | (F.col("user") % 5 == 0)
    return report(*cold(spark, sf_dir, r=r.where(hide)), ("plain_item_pred", "private_item_engine", "base_als"))


QUERIES = {n: predictions(n) for n in METHODS} | {f.__name__: f for f in (mae_report, mae_report_all, coverage, mae_by_alpha, mae_by_k, mae_by_overlap, mae_by_profile_size, mae_by_budget_item, mae_by_budget_user, mae_homogeneous, cost_user_vs_item)}
#: Cold start hides all that the single-domain baseline needs; it is shown where three ratings are left.
QUERIES["base_item_knn_single"] = predictions("base_item_knn_single", aux=3)
