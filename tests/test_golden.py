"""The micro fixtures: similarities, tiers, paths, stand-ins, predictions by hand-checked numbers."""

import math

import pytest
from pyspark.sql import functions as F

from bridgerec.operators import graph, paths, profiles, recommend
from bridgerec.sources.ratings import MICRO_TWO_PATHS, micro
from bridgerec.sources.stages import materialise

PAIRS = {
    "m1 m2": (0.408881, 1, 0.25), "m1 m3": (-0.691367, 1, 0.25), "m1 m4": (0.638877, 1, 0.333333), "m1 m5": (-0.638877, 1, 0.333333), "m2 m3": (-0.849160, 0, 0), "m4 m5": (-1, 1, 1), "b1 m2": (0.36, 1, 0.333333), "b1 m3": (-0.186401, 0, 0),
    "b3 m2": (-0.210674, 0, 0), "b3 m3": (0.109083, 1, 0.25), "b1 b2": (0.499756, 1, 0.333333), "b1 b3": (-0.959737, 0, 0), "b2 b3": (-0.584920, 0, 0), "b2 b4": (0.780869, 1, 0.5), "b2 b5": (-0.780869, 1, 0.5), "b4 b5": (-1, 1, 1),
}
PATHS = {
    "m1 b1": 0.384441, "m1 b2": 0.422879, "m1 b3": -0.291142, "m1 b4": 0.512376, "m1 b5": 0.121942, "m2 b1": 0.36, "m2 b2": 0.429878, "m2 b4": 0.546875, "m2 b5": 0.026296, "m3 b3": 0.109083, "m4 b1": 0.469253, "m4 b2": 0.476878,
    "m4 b3": 0.018864, "m4 b4": 0.537676, "m4 b5": 0.225329, "m5 b1": 0.043335, "m5 b2": 0.157440, "m5 b3": -0.407054, "m5 b4": 0.282126, "m5 b5": -0.030222,
}


@pytest.fixture(scope="module")
def world(spark):
    r = materialise(micro(spark), "micro")
    stats = graph.item_stats(r)
    p = materialise(graph.pair_stats(r, stats), "pairs")
    t = materialise(graph.tiers(r, p), "tiers")
    e = graph.top_k_by_tier(p, t, None)
    return r, stats, p, t, materialise(paths.enumerate_paths(e, t, trails=True), "paths")


def test_pairs_and_tiers(world):
    _, _, p, t, _ = world
    got = {f"{x.item_a} {x.item_b}": (x.sim, x.agree, x.agree_norm) for x in p.collect()}
    assert got.keys() == PAIRS.keys()
    for k, v in PAIRS.items():
        assert got[k] == pytest.approx(v, abs=2e-6)
    tier = {x["item"]: x.tier for x in t.collect()}
    assert tier == {"m2": "BB", "m3": "BB", "m1": "NB", "m4": "NN", "m5": "NN", "b1": "BB", "b3": "BB", "b2": "NB", "b4": "NN", "b5": "NN"}


def test_path_similarity(world):
    r, _, p, _, ps = world
    cs = paths.aggregated(ps)
    assert {f"{x.src_item} {x.tgt_item}": x.path_sim for x in cs.collect()} == pytest.approx(PATHS, abs=2e-6)
    longest = ps.where("head = 'm4' and tail = 'b4'").first()
    assert longest.trail == ["m4", "m1", "m2", "b1", "b2", "b4"] and longest.cert == pytest.approx(0.00463, abs=1e-6)
    direct = {f"{x.src_item} {x.tgt_item}": x.path_sim for x in paths.with_direct(cs, p).where("direct").collect()}
    assert direct == pytest.approx({"m2 b1": 0.36, "m3 b3": 0.109083, "m2 b3": -0.210674, "m3 b1": -0.186401}, abs=2e-6)


def test_two_paths_weighted_and_not(spark):
    r = micro(spark, MICRO_TWO_PATHS)
    p = materialise(graph.pair_stats(r), "pairs")
    t = graph.tiers(r, p)
    e = materialise(graph.top_k_by_tier(p, t, None), "edges")
    t = materialise(t, "tiers")
    ps = paths.enumerate_paths(e, t)
    at = lambda cs: cs.where("src_item = 'm1' and tgt_item = 'b1'").first().path_sim
    assert at(paths.aggregated(ps)) == pytest.approx(0.187529, abs=2e-6)
    assert at(paths.aggregated(ps, weighted=False)) == pytest.approx(0.151413, abs=2e-6)
    one = paths.beam(e, t, 1).where("src_item = 'm1' and tgt_item = 'b1'").first()
    assert abs(one.path_sim - 0.187529) <= one.error_bound + 1e-6


def test_standins_profiles_predictions(world):
    r, stats, p, t, ps = world
    cs = paths.aggregated(ps)
    probs = profiles.private_probs(cs.where("src_item = 'm1'"), 0.8).collect()
    assert {x.tgt_item: x.prob for x in probs} == pytest.approx({"b1": 0.205926, "b2": 0.207516, "b3": 0.179900, "b4": 0.211263, "b5": 0.195394}, abs=2e-6)
    m = profiles.best(cs)
    assert {x.src_item: x.tgt_item for x in m.collect()} == {"m1": "b4", "m2": "b4", "m3": "b3", "m4": "b4", "m5": "b4"}
    prof = materialise(profiles.mapped(r, m), "profile")
    assert {(x.user, x["item"]): x.stars for x in prof.where("user in ('ana','bob','fay')").collect()} == pytest.approx({("ana", "b4"): 5, ("ana", "b3"): 2, ("bob", "b4"): 5, ("bob", "b3"): 1, ("fay", "b4"): 10 / 3})
    nbrs = recommend.item_neighbours(p, None, "tgt")
    ana = prof.where("user = 'ana'")
    got = {x["item"]: x.pred for x in recommend.item_predict(nbrs, ana, stats).collect()}
    assert got["b1"] == pytest.approx(4.0) and got["b2"] == pytest.approx(5.357602, abs=2e-6) and got["b5"] == pytest.approx(0.0, abs=1e-6)
    filled = {x["item"]: x.pred for x in recommend.item_predict(nbrs, ana, stats, fill="item_mean").collect()}
    assert filled["b2"] == pytest.approx(5.184555, abs=2e-6) and filled["b5"] == pytest.approx(0.438476, abs=2e-6)
    aged = ana.withColumn("step", F.when(F.col("item") == "b4", 3).otherwise(1))
    timed = {x["item"]: x.pred for x in recommend.item_predict(nbrs, aged, stats, alpha=0.2).collect()}
    assert timed["b2"] == pytest.approx(5.498594, abs=2e-6)
    same = {x["item"]: x.pred for x in recommend.item_predict(nbrs, aged, stats, alpha=0.0).collect()}
    assert same == pytest.approx(got)


def test_user_similarities(world):
    s = {(x.u, x.v): x.sim for x in recommend.user_similarities(world[0]).collect()}
    want = {("ana", "bob"): -0.8, ("ana", "cec"): 0.359211, ("bob", "cec"): -0.610658, ("cec", "dan"): -0.762001, ("ana", "fay"): 0, ("dan", "eve"): 0}
    for k, v in want.items():
        assert s[k] == pytest.approx(v, abs=2e-6) and s[k[::-1]] == s[k]


def test_salted_co_ratings_equal_plain(world):
    r = world[0]
    cols = ["item_a", "item_b", "user"]
    rows = lambda h: sorted(map(tuple, graph.co_ratings(r, heavy=h).select(*cols).collect()))
    assert rows(1) == rows(2) == rows(2000)


def test_halfway_path_similarities_round_as_in_sql(spark):
    """Means of two similarities of nine digits lie halfway at the ninth; what they round to decides ties."""
    rows = [(f"m{i}", "b", 1, (1e-9 * (100_000_001 + 7919 * i)) + 1e-9 * (500_000_000 + 104_730 * i), 2.0, 0.3) for i in range(2000)]
    df = spark.createDataFrame(rows, "head string, tail string, hops int, acc_ws double, acc_w double, cert double")
    got = {x.src_item: x.path_sim for x in paths.aggregated(df).collect()}
    assert got == {h: math.floor(c * ws / w / c * 1e9 + 0.5) / 1e9 for h, _, _, ws, w, c in rows}
