"""Pairs made in numpy against their definition by joins and windows."""

from bridgerec.operators import graph, private, recommend
from bridgerec.plans import worlds

SMALL = "/root/testdata/sf0.001"


def sixth(df, *cols):
    return sorted(tuple(round(v, 6) if isinstance(v, float) else v for v in x) for x in df.select(*cols).collect())


def test_item_pairs_in_numpy(spark):
    """Neighbours and private draws of whole items come from one exchange, without a window, and equal the definition."""
    w, _, _ = worlds.cold(spark, SMALL, 5)
    all_of, budget, where = (lambda c: graph.F.lit(True)), private.PrivacyBudget(0.3, 0.8, k=5), "a.domain = 'tgt' and b.domain = 'tgt'"
    near, drawn = w.nbrs_of(all_of), w.private_nbrs_of(all_of, budget)
    for df in (near, drawn):
        plan = df._jdf.queryExecution().executedPlan().toString()
        assert "MapInArrow" in plan and "Window" not in plan
    m = graph.meetings(w.bundles, where, all_of)
    want = private.noisy_neighbours(private.neighbours(private.scored_meetings(m, budget), worlds.SEED), worlds.SEED)
    assert sixth(near, "item", "nbr", "sim", "rank") == sixth(recommend.ranked(w.directed(where, all_of), 5), "item", "nbr", "sim", "rank")
    assert sixth(drawn, "item", "nbr", "sim", "rank") == sixth(want, "item", "nbr", "sim", "rank") != []


def test_user_pairs_in_numpy(spark, monkeypatch):
    """Users' neighbours and private draws come without a window and equal the definition, with users too heavy for a task too."""
    w, users, hidden = worlds.cold(spark, SMALL, 5)
    all_of, budget = (lambda c: graph.F.lit(True)), private.PrivacyBudget(0.6, 0.3, k=5)
    own = w.asked_profile(users)
    both = w.among(users, own)
    not_asked = users.withColumnRenamed("user", "v")
    p = recommend.user_pairs(both, users).join(not_asked, "v", "left_anti")
    near = recommend.nearest_users(p.select("u", "v", "sim"), 5)
    drawn = private.user_neighbours(p, private.user_sensitivity(both, p, users), budget, worlds.SEED)
    pred = lambda **how: sixth(recommend.user_predict(near, both, own=own, wanted=hidden, **how), "user", "item", "pred", "support")
    assert pred(short=True) == pred() != []
    want = [sixth(df, "u", "v", "sim", "rank") for df in (near, drawn)]
    crowd = w.crowd(both, users)
    assert "Window" not in crowd.nearest(5)._jdf.queryExecution().executedPlan().toString()
    assert [sixth(df, "u", "v", "sim", "rank") for df in (crowd.nearest(5), crowd.drawn(budget, None, worlds.SEED, all_of))] == want
    monkeypatch.setattr(graph, "HEAVY", 6)
    crowd = w.crowd(both, users)
    assert crowd.sizes[1] > 6
    assert [sixth(df, "u", "v", "sim", "rank") for df in (crowd.nearest(5), crowd.drawn(budget, None, worlds.SEED, all_of))] == want


def test_standins_of_all_eps_in_one_pass(spark, monkeypatch):
    """The best stand-ins and the draws for every eps are written together, and are those of each alone."""
    w, users, _ = worlds.cold(spark, SMALL, 5)
    w.draws, made, once = (0.3, 0.6), [], worlds.in_slices
    monkeypatch.setattr(worlds, "in_slices", lambda make, name, n: made.append(name) or once(make, name, n))
    rows = lambda df: sixth(df, "user", "item", "stars")
    got = [rows(w.asked_profile(users)), rows(w.private_profile(users, 0.3)), rows(w.private_profile(users, 0.6))]
    assert made.count("mapping") == 1 and "private-standins" not in made
    cs = w.cross
    want = [worlds.profiles.best(cs), *(worlds.profiles.private(cs, eps, worlds.SEED) for eps in (0.3, 0.6))]
    assert got == [rows(worlds.profiles.with_native(worlds.profiles.mapped(w.rated_by(users), m), w.r)) for m in want] and all(got)
