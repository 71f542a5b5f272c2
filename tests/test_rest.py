"""Streaming, sources, functions, privacy, evaluation, plan shapes."""

import math
from collections import Counter

import pytest
from pyspark.sql import functions as F

from bridgerec.functions import rng, udfs
from bridgerec.operators import evaluate, graph, paths, private, profiles, recommend
from bridgerec.sources import files
from bridgerec.sources.ratings import micro
from bridgerec.sources.stages import materialise, table
from bridgerec.streaming import profiles as streaming

SMALL = "/root/testdata/sf0.001"


def test_stream_equals_batch_and_restarts(spark, tmp_path):
    ev = table(spark, SMALL, "events").orderBy("ts").limit(600)
    src = f"{tmp_path}/in"
    ev.coalesce(1).write.mode("append").parquet(src)
    mapping = spark.createDataFrame([(k, k + 50) for k in range(25)], "src_item long, tgt_item long")
    args = (src, mapping, f"{tmp_path}/out", f"{tmp_path}/ck")
    want = streaming.map_ratings(ev.select("event_id", "ts", F.col("user_id").alias("user"), F.from_json("props", "k BIGINT")["k"].alias("item"), F.expr(streaming.STARS).alias("stars")), mapping).groupBy("user", "item").agg(F.avg("stars").alias("stars"))
    once = {(r.user, r["item"]): r.stars for r in streaming.update_profiles(spark, *args).collect()}
    assert once == pytest.approx({(r.user, r["item"]): r.stars for r in want.collect()})
    assert {(r.user, r["item"]): r.stars for r in streaming.update_profiles(spark, *args).collect()} == pytest.approx(once)


def test_import_keeps_rejects(spark, tmp_path):
    (tmp_path / "r.csv").write_text("user,item,domain,stars,ts,step\n1,2,src,5,2020-01-01 00:00:00,1\nx,2,src,5,2020-01-01 00:00:00,1\n1,3,src,9,2020-01-01 00:00:00,1\n")
    good, bad = files.import_ratings(spark, str(tmp_path / "r.csv"), "csv")
    assert (good.count(), bad.count()) == (1, 2)


def test_planted_source_and_udfs(spark):
    spark.dataSource.register(files.PlantedRatings)
    r = spark.read.format("planted_ratings").options(users="40", items="20", parts="3").load()
    assert r.select("user").distinct().count() == 40 and {x.stars for x in r.select("stars").distinct().collect()} <= {1, 3, 5}
    two = spark.createDataFrame([([1.0, 0.0], [1.0, 1.0]), ([0.0, 0.0], [1.0, 0.0])], "a array<double>, b array<double>")
    assert [x[0] for x in two.select(udfs.np_cosine("a", "b")).collect()] == [pytest.approx(1 / math.sqrt(2)), None]
    assert [tuple(x) for x in udfs.PathTrail(F.lit("a>b>c")).collect()] == [(1, "a", "b"), (2, "b", "c")]
    m = micro(spark)
    ours = {x.v: x.sim for x in recommend.user_similarities(m).where("u = 'ana'").collect()}
    dense = {x.v: x.sim for x in udfs.dense_user_similarity(m, "ana").collect()}
    assert ours == pytest.approx({k: dense[k] for k in ours}, abs=1e-8)


def test_draws(spark):
    assert spark.range(1).select(rng.uniform("a", F.lit(1))).first()[0] == pytest.approx(0.05252296790217059, abs=1e-12)
    cs = spark.createDataFrame([("s", t, v) for t, v in (("a", 1.0), ("b", 0.0), ("c", -1.0))], "src_item string, tgt_item string, path_sim double")
    probs = {x.tgt_item: x.prob for x in profiles.private_probs(cs, 2.0).collect()}
    many = cs.crossJoin(spark.range(3000)).withColumn("src_item", F.col("id").cast("string"))
    for method in ("gumbel", "cdf"):
        got = Counter(x.tgt_item for x in profiles.private(many, 2.0, "seed", method).collect())
        assert all(abs(got[t] / 3000 - p) < 0.04 for t, p in probs.items())
    sure = profiles.private(cs, 10_000.0, "seed").first()
    assert sure.tgt_item == "a"


def test_budget():
    b = private.PrivacyBudget(0.3, 0.8)
    assert b.split()["neighbours"] + b.split()["noise"] == 0.8 and b.total(2, 3) == pytest.approx(3.0)
    with pytest.raises(ValueError):
        private.PrivacyBudget(eps=0)
    with pytest.raises(ValueError):
        evaluate.assert_mae_range(4.1)
    evaluate.assert_mae_range(0)


def test_exact_sensitivity_is_what_deletion_does(spark):
    r = micro(spark)
    rows = [tuple(x) for x in r.select("user", "item", "stars").collect()]
    mean = {u: sum(s for v, _, s in rows if v == u) / sum(v == u for v, _, _ in rows) for u, _, _ in rows}
    z = {(u, i): s - mean[u] for u, i, s in rows}

    def sim(i, j, gone=None):
        n = lambda k: math.sqrt(sum(v * v for (u, x), v in z.items() if x == k and u != gone))
        dot = sum(z[u, i] * z[u, j] for u in mean if u != gone and (u, i) in z and (u, j) in z)
        return dot / (n(i) * n(j)) if n(i) * n(j) > 1e-9 else 0.0

    for x in private.sensitivity(r, graph.pair_stats(r)).collect():
        common = [u for u in mean if (u, x.item_a) in z and (u, x.item_b) in z]
        assert x.ss == pytest.approx(max(abs(sim(x.item_a, x.item_b, u) - sim(x.item_a, x.item_b)) for u in common), abs=1e-6)


def test_loose_budget_gives_plain_neighbours(spark):
    r = micro(spark)
    stats = graph.item_stats(r)
    p = materialise(graph.pair_stats(r, stats), "pairs")
    b = private.PrivacyBudget(1e6, 1e9, k=2)
    s = private.scored(p, private.sensitivity(r, p).withColumn("ss", F.lit(0.5)), b)
    chosen = {(x["item"], x.nbr) for x in private.neighbours(s, "s").collect()}
    assert chosen == {(x["item"], x.nbr) for x in recommend.item_neighbours(p, 2, "tgt").collect()}


def test_every_user_is_asked(spark):
    """The recommenders' queries against brute force over all users of the view."""
    from bridgerec.plans.queries import QUERIES
    from bridgerec.plans.worlds import K_LAYERED
    from bridgerec.sources import ratings

    rows = [(x.user, x["item"], x.stars, x.domain) for x in ratings.layered(spark, SMALL).collect()]
    of_item: dict = {}
    for u, i, s, _ in rows:
        of_item.setdefault(i, {})[u] = s
    y: dict = {}
    for i, by in of_item.items():
        mean = sum(by.values()) / len(by)
        for u, s in by.items():
            y.setdefault(u, {})[i] = s - mean
    norm = {u: math.sqrt(sum(v * v for v in p.values())) for u, p in y.items()}
    want = {}
    for u, p in y.items():
        sims = []
        for v, q in y.items():
            both = p.keys() & q.keys()
            if u != v and both:
                sims.append((sum(p[i] * q[i] for i in both) / (norm[u] * norm[v]) if norm[u] * norm[v] > 1e-9 else 0.0, v))
        want |= {(u, r + 1): s for r, (s, _) in enumerate(sorted(sims, key=lambda x: (-round(x[0], 9), x[1]))[:K_LAYERED])}
    got = {(x.u, x["rank"]): x.sim for x in QUERIES["user_neighbours"](spark, SMALL).collect()}
    assert got == pytest.approx(want, abs=2e-6) and any(u % 20 for u, _ in got)
    nbrs = {x["item"] for x in QUERIES["item_cf_predict"](spark, SMALL).select("user", F.col("user").alias("item")).distinct().collect()}
    assert any(u % 20 for u in nbrs) and nbrs <= {u for u, _, _, d in rows if d == "tgt"}


def test_workloads_run_all_cells(spark, monkeypatch):
    from bridgerec.plans import workloads

    seen = []
    monkeypatch.setattr(workloads, "report", lambda w, users, hidden, names: seen.append(set(names)) or spark.createDataFrame([(1,)], "n int"))
    assert {x.aux for x in workloads.mae_by_profile_size(spark, SMALL).collect()} == set(range(7))
    assert all({"plain_item_pred", "private_item_engine"} <= s for s in seen)
    seen.clear()
    workloads.mae_by_overlap(spark, SMALL).collect()
    assert seen and all({"plain_item_pred", "plain_user_pred"} <= s for s in seen)
    assert set(workloads.EPSILONS) >= {0.1, 0.3, 0.6, 0.8, 1.0} and max(workloads.EPSILONS) > 100


def test_plan_shapes(spark):
    p = spark.createDataFrame([(1, 2, "src", "tgt", 0.5, 1, 0.5)], "item_a long, item_b long, dom_a string, dom_b string, sim double, agree long, agree_norm double")
    t = spark.createDataFrame([(1, "src", "BB"), (2, "tgt", "BB")], "item long, domain string, tier string")
    plan = lambda d: d._jdf.queryExecution().toString()
    e = graph.top_k_by_tier(p, t, 3)
    assert "WindowGroupLimit" in plan(e)
    for d in (e, paths.enumerate_paths(e, t), graph.co_ratings(micro(spark))):
        assert "CartesianProduct" not in plan(d) and "BroadcastNestedLoopJoin" not in plan(d)


def test_user_sensitivity_is_what_deletion_does(spark):
    r = micro(spark)
    rows = [tuple(x) for x in r.select("user", "item", "stars").collect()]
    mean = {i: sum(s for _, j, s in rows if j == i) / sum(j == i for _, j, _ in rows) for _, i, _ in rows}
    y = {(u, i): s - mean[i] for u, i, s in rows}

    def sim(u, v, gone=None):
        n = lambda k: math.sqrt(sum(a * a for (w, i), a in y.items() if w == k and i != gone))
        dot = sum(y[u, i] * y[v, i] for i in mean if i != gone and (u, i) in y and (v, i) in y)
        return dot / (n(u) * n(v)) if n(u) * n(v) > 1e-9 else 0.0

    pairs = recommend.user_pairs(r)
    got = private.user_sensitivity(r, pairs).collect()
    assert len(got) == pairs.count() > 0
    for x in got:
        both = [i for i in mean if (x.u, i) in y and (x.v, i) in y]
        assert x.ss == pytest.approx(max(abs(sim(x.u, x.v, i) - sim(x.u, x.v)) for i in both), abs=1e-6)


def test_popular_items_are_cut_into_blocks(spark):
    """Blocks of raters change no similarity."""
    r = micro(spark)
    whole = {(x.u, x.v): (x.ya, x.yb) for x in recommend.user_co_ratings(r).groupBy("u", "v").agg(F.round(F.sum("ya"), 9).alias("ya"), F.round(F.sum("yb"), 9).alias("yb")).collect()}
    cut = {(x.u, x.v): (x.ya, x.yb) for x in recommend.user_co_ratings(r, heavy=2).groupBy("u", "v").agg(F.round(F.sum("ya"), 9).alias("ya"), F.round(F.sum("yb"), 9).alias("yb")).collect()}
    assert whole == cut and whole


def test_loose_budgets_give_the_plain_engine(spark):
    """With one sensitivity for all pairs, and budgets that grow, stand-ins and predictions are the plain engine's.

    A small rho widens the floor under the k-th similarity; without, what lies below ties with the k-th.
    """
    from bridgerec.plans.worlds import cold

    k = 5
    w, users, hidden = cold(spark, SMALL, k)
    best = {x.src_item: x.path_sim for x in w.mapping.collect()}
    drawn = {x.src_item: x.path_sim for x in profiles.private(w.cross, 1e12, "seed").collect()}
    assert drawn == best
    w.__dict__["ss"] = w.ss.withColumn("ss", F.lit(0.5))
    nbrs = materialise(w.private_nbrs(private.PrivacyBudget(1.0, 1e8, rho=1e-9, k=k)), "loose")
    sims: dict = {}
    for x in recommend.item_neighbours(w.pairs, None, "tgt").collect():
        sims.setdefault(x["item"], []).append(x.sim)
    chosen: dict = {}
    for x in nbrs.collect():
        chosen.setdefault(x["item"], []).append(x.sim)
    # The width is at most the k-th similarity, so where that is negative all below 0 count as 0, in the method itself.
    clear = {i for i, v in sims.items() if len(v) > k and sorted(v)[-k] > 0}
    assert len(clear) > 50 and all(sorted(chosen[i]) == pytest.approx(sorted(sims[i])[-k:], abs=1e-5) for i in clear)
    alone = {i for i in clear if sorted(sims[i])[-k] - sorted(sims[i])[-k - 1] > 1e-5}  # no tie decides
    loose = recommend.item_predict(nbrs, w.asked_profile(users), w.stats, wanted=hidden)
    want = {(x.user, x["item"]): x.pred for x in w.item_pred(users, wanted=hidden).collect() if x["item"] in alone}
    assert {(x.user, x["item"]): x.pred for x in loose.collect() if x["item"] in alone} == pytest.approx(want, abs=1e-5) and len(want) > 5
    with pytest.raises(ValueError):
        w.user_pred(users, alpha=0.1)
    with pytest.raises(ValueError):
        profiles.complete(w.mapping, w.stats, "other")
    pairs = w.pairs
    w.release()
    assert spark.read.parquet(pairs._stage_path).count() == 0


def test_matrix_factorisation_privacy_and_homogeneous(spark):
    from bridgerec.plans.queries import BUDGET, QUERIES

    for name in ("base_als", "als_on_mapped"):
        got = QUERIES[name](spark, SMALL).collect()
        known = [x.pred for x in got if x.pred is not None]
        assert len(got) == 119 and all(-2 < p < 8 for p in known)
        assert (len(known) > 80) == (name == "als_on_mapped") or len(known) > 80
    x = QUERIES["empirical_privacy"](spark, SMALL).first()
    assert x.n_items > 0 and x.max_log_ratio <= BUDGET.eps
    rows = {r.method: r for r in QUERIES["mae_homogeneous"](spark, SMALL).collect()}
    assert set(rows) == {"plain_item_pred", "private_item_engine", "base_als"} and all(0 < r.mae < 4 and r.n_pred > 0 for r in rows.values())


def test_streaming_windows_state_and_outputs(spark, tmp_path):
    ev = table(spark, SMALL, "events").orderBy("ts").limit(400).withColumn("props", F.lit('{"k": 1}'))
    rows = materialise(ev, "events")
    for i, (lo, hi) in enumerate(((0, 0.5), (0.5, 1.0))):
        q = rows.agg(F.expr(f"percentile_approx(unix_micros(cast(ts as timestamp)), array({lo}, {hi}))")).first()[0]
        part = rows.where(F.unix_micros(F.col("ts").cast("timestamp")).between(q[0] + (i > 0), q[1]))
        part.coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    stars = {(x.user_id, x.ts): x for x in rows.collect()}
    assert len(stars) <= 400

    def clean():
        return streaming.clean(streaming.source(spark, f"{tmp_path}/in"), "1 hour")

    batch = rows.select(F.col("user_id").alias("user"), F.col("ts").cast("timestamp").alias("ts"), F.expr(streaming.STARS).alias("stars"))
    for kind in ("tumbling", "sliding", "session"):
        streaming.run(streaming.windowed(clean(), kind), f"{tmp_path}/w-{kind}", f"{tmp_path}/ck-{kind}")
        got = {tuple(x) for x in spark.read.parquet(f"{tmp_path}/w-{kind}").drop("batch").collect()}
        want = {tuple(x) for x in streaming.windowed(batch, kind).collect()}
        assert got and got <= want  # windows that the watermark has not passed yet are still open
    streaming.run(streaming.running_means(clean()), f"{tmp_path}/m", f"{tmp_path}/ck-m", "update")
    last = {}
    for x in spark.read.parquet(f"{tmp_path}/m").orderBy("batch").collect():
        last[x.user] = (x.n, x.sum_stars)
    assert last == {x.user: (x.n, x.s) for x in batch.groupBy("user").agg(F.count("*").alias("n"), F.sum("stars").alias("s")).collect()}
    q = streaming.running_means(clean()).writeStream.outputMode("complete").format("memory").queryName("totals").trigger(availableNow=True).option("checkpointLocation", f"{tmp_path}/ck-mem").start()
    q.awaitTermination()
    assert {x.user: (x.n, x.sum_stars) for x in spark.table("totals").collect()} == last


def test_stream_join_and_expiring_state(spark, tmp_path):
    rows = [(i, f"2024-01-01 {h:02}:{m:02}:00", u, t, 1.0, '{"k": 7}') for i, (h, m, u, t) in enumerate([(0, 0, 1, "click"), (0, 10, 1, "purchase"), (0, 50, 1, "purchase"), (0, 20, 2, "purchase"), (0, 30, 2, "click"), (2, 0, 3, "view"), (20, 0, 4, "view"), (23, 0, 4, "view")])]
    df = spark.createDataFrame(rows, "event_id long, t string, user_id long, event_type string, value double, props string").select("event_id", F.col("t").cast("timestamp_ntz").alias("ts"), "user_id", "event_type", "value", "props")
    for lo, hi in ((0, 5), (6, 6), (7, 7)):
        df.where(F.col("event_id").between(lo, hi)).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")

    def clean():
        return streaming.clean(streaming.source(spark, f"{tmp_path}/in"), "1 hour")

    streaming.run(streaming.follow_ups(clean()), f"{tmp_path}/j", f"{tmp_path}/ckj")
    assert [(x.user, str(x.ts)[11:16]) for x in spark.read.parquet(f"{tmp_path}/j").collect()] == [(1, "00:10")]
    streaming.run(streaming.expiring_means(clean()), f"{tmp_path}/e", f"{tmp_path}/cke")
    got = spark.read.parquet(f"{tmp_path}/e").collect()
    assert {(x.user, x.n, x.mean) for x in got if x.expired} >= {(1, 3, 13 / 3), (2, 2, 4.0), (3, 1, 2.0)}
    assert max(x.n for x in got if x.user == 4) == 2 and not any(x.expired for x in got if x.user == 4)


def test_sinks(spark, tmp_path):
    r = micro(spark)
    files.write(r, f"{tmp_path}/p", ["domain"])
    plan = spark.read.parquet(f"{tmp_path}/p").where("domain = 'src'")
    assert "PartitionFilters: [isnotnull(domain" in plan._jdf.queryExecution().toString() and plan.count() == r.where("domain = 'src'").count()
    spark.sql("DROP TABLE IF EXISTS t_bucketed")
    files.write_bucketed(r, "t_bucketed", "item", 4)
    t = spark.table("t_bucketed")
    plan = t.groupBy("item").agg(F.count("*").alias("n"))._jdf.queryExecution().toString()
    assert "Exchange hashpartitioning(item" not in plan
    spark.sql("DROP TABLE t_bucketed")
    lists = spark.createDataFrame([(1, 5, 4.25, 2), (1, 6, 4.5, 1), (2, 5, 3.0, 1)], "user long, item long, pred double, rank int")
    files.serve(lists, f"{tmp_path}/lists")
    back = {x.user: [(e["rank"], e["item"], e["pred"]) for e in x["items"]] for x in spark.read.json(f"{tmp_path}/lists").collect()}
    assert back == {1: [(1, 6, 4.5), (2, 5, 4.25)], 2: [(1, 5, 3.0)]}
    files.write(lists, f"{tmp_path}/j", fmt="json")
    assert spark.read.json(f"{tmp_path}/j").count() == 3
    lists.write.format("noop").mode("overwrite").save()


def test_neighbours_are_cut_before_the_exchange(spark):
    p = materialise(graph.pair_stats(micro(spark)), "pairs")
    assert "WindowGroupLimit" in recommend.item_neighbours(p, 3)._jdf.queryExecution().toString()
    assert "WindowGroupLimit" in recommend.nearest_users(recommend.user_similarities(micro(spark)), 3)._jdf.queryExecution().toString()


def test_entry_without_training_data_operators():
    import subprocess
    import sys
    from pathlib import Path

    root = Path(__file__).resolve().parents[1]
    code = "import sys; sys.modules['bridgerec.llm'] = None; sys.modules['corpus_pipeline'] = None; import __spark_entry__ as e; q = e.queries(); assert 'pipeline' not in q and 'path_sim' in q; e.oracle_sql()"
    subprocess.run([sys.executable, "-c", code], cwd=root, check=True)


def test_param_grid_reads_a_table(spark):
    """The grid's values come from a table that Spark reads."""
    from bridgerec.plans.queries import QUERIES

    got = QUERIES["op_param_grid"](spark, SMALL)
    li = table(spark, SMALL, "lineitem")
    want = {(x.l_discount, y.l_linenumber) for x in li.select("l_discount").distinct().collect() for y in li.select("l_linenumber").distinct().collect()}
    assert got.inputFiles() and {tuple(x) for x in got.collect()} == want and got.count() == len(want) > 20


def test_slices_give_the_whole_tables(spark, monkeypatch):
    """Tables over pairs made in slices equal those made at once, and leave no shuffle files behind."""
    from pathlib import Path

    from bridgerec.plans import worlds

    def rows(slices):
        split = worlds.cold(spark, SMALL, 5)[0]
        split.__dict__["slices"] = slices
        return [sorted(map(tuple, df.collect())) for df in (split.pairs.select("item_a", "item_b", "sim", "agree"), split.tiers, split.edges.select("item", "nbr", "sim"), split.mapping, split.nbrs, split.all_nbrs, split.ss.select("item_a", "item_b", "ss"))]

    whole = rows(1)
    root = Path(spark.sparkContext._jsc.sc().env().blockManager().diskBlockManager().localDirs()[0].toString())
    before = {p for p in root.rglob("shuffle_*.data")}
    assert rows(3) == whole and all(whole)
    # Only what collect() shuffles may be left; the slices wrote several tables through exchanges.
    assert len({p for p in root.rglob("shuffle_*.data")} - before) == 0


def test_staged_engines_write_no_pairs(spark, monkeypatch):
    """Engines' tables from users' lists equal those from all pairs, in blocks and slices too, and pairs are never written."""
    from bridgerec.plans import worlds

    monkeypatch.setattr(graph, "HEAVY", 3)
    r = micro(spark)
    tiers = graph.tiers(r, graph.pair_stats(r))
    assert sorted(map(tuple, graph.rated_tiers(r).collect())) == sorted(map(tuple, tiers.collect()))
    w, users, hidden = worlds.cold(spark, SMALL, 5)
    w.__dict__["slices"] = 3
    w.__dict__["bundles"] = materialise(graph.bundles(graph.centred(w.r, 3), w.stats, w.tiers), "bundles")
    sixth = lambda df, *cols: sorted(tuple(round(v, 6) if isinstance(v, float) else v for v in x) for x in df.select(*cols).collect())
    budget = private.PrivacyBudget(0.3, 0.8, k=5)
    got = [sixth(w.nbrs, "item", "nbr", "sim"), sixth(w.all_nbrs, "item", "nbr", "sim"), sixth(w.mapping, "src_item", "tgt_item", "path_sim"), sixth(w.private_nbrs(budget), "item", "nbr", "sim", "rank"), sixth(w.item_pred(users, wanted=hidden), "user", "item", "pred", "support")]
    assert "pairs" not in w.__dict__ and "cross" not in w.__dict__ and "edges" not in w.__dict__
    p = materialise(graph.pair_stats(w.r, w.stats), "pairs")
    assert sorted(map(tuple, graph.rated_tiers(w.r).collect())) == sorted(map(tuple, graph.tiers(w.r, p).collect()))
    cs = paths.with_direct(paths.staged(graph.top_k_by_tier(p, w.tiers, 5), w.tiers, 5), p)
    drawn = private.noisy_neighbours(private.neighbours(private.scored(p, private.sensitivity(w.r, p), budget), worlds.SEED), worlds.SEED)
    near = recommend.item_neighbours(p, 5, "tgt")
    want = [sixth(near, "item", "nbr", "sim"), sixth(recommend.item_neighbours(p, 5), "item", "nbr", "sim"), sixth(profiles.best(cs), "src_item", "tgt_item", "path_sim"), sixth(drawn, "item", "nbr", "sim", "rank"), sixth(recommend.item_predict(near, w.asked_profile(users), w.stats, wanted=hidden), "user", "item", "pred", "support")]
    assert got == want and all(got)


def test_predictions_write_no_neighbours(spark):
    """Neighbours of a slice are made as its predictions are, never written; predictions equal those from written ones."""
    from bridgerec.plans import workloads, worlds

    w, users, hidden = worlds.cold(spark, SMALL, 5)
    w.__dict__["slices"] = 3
    rows = lambda: [sorted((x.user, x["item"], round(x.pred, 6), x.support) for x in p.collect()) for p in (w.item_pred(users, wanted=hidden), workloads.linked_knn(w, users, hidden))]
    got = rows()
    assert "nbrs" not in w.__dict__ and "all_nbrs" not in w.__dict__
    assert w.nbrs.count() and w.all_nbrs.count()
    assert got == rows() and all(got)


def test_private_users_in_slices(spark, monkeypatch):
    """The private user-based engine in slices of asked users predicts what it does at once, and one slice's pairs are there at a time."""
    from bridgerec.plans import worlds

    w, users, hidden = worlds.cold(spark, SMALL, 5)
    budget, made = private.PrivacyBudget(0.6, 0.3, k=5), []
    monkeypatch.setattr(worlds, "release", lambda *frames: made.extend(frames))
    rows = lambda: sorted((x.user, x["item"], round(x.pred, 6), x.support) for x in w.private_user_pred(users, budget, wanted=hidden).collect())
    whole = rows()
    assert whole and not [x for x in made if "user-pairs" in x._stage_path]
    monkeypatch.setattr(worlds, "user_slices", lambda r, asked: 3)
    assert rows() == whole
    assert len([x for x in made if "user-pairs" in x._stage_path]) == 2


def test_only_asked_users_are_mapped(spark, monkeypatch):
    """Engines map the asked users' ratings and no others; their profiles are those of the whole mapping."""
    from bridgerec.operators import profiles
    from bridgerec.plans import worlds

    mapped, given = profiles.mapped, []
    monkeypatch.setattr(worlds.profiles, "mapped", lambda r, *a, **how: given.append(r) or mapped(r, *a, **how))
    w, users, _ = worlds.cold(spark, SMALL, 5)
    rows = lambda df: sorted(map(tuple, df.select("user", "item", "stars", "step", "origin").collect()))
    got, drawn = rows(w.asked_profile(users)), rows(w.private_profile(users, 0.3))
    asked = {x.user for x in users.collect()}
    assert len(given) == 2 and drawn and all({x.user for x in r.select("user").distinct().collect()} <= asked for r in given)
    assert got and got == rows(profiles.with_native(mapped(w.r, w.mapping).join(users, "user", "left_semi"), w.r))
    assert w.asked_profile(users) is not None and len(given) == 2


def test_split_reads_written_ratings(spark, monkeypatch):
    """The cold-start split makes the ratings once: it reads them from a table that goes afterwards."""
    from bridgerec.plans import worlds

    given, gone, split = [], [], worlds.evaluate.cold_start
    monkeypatch.setattr(worlds.evaluate, "cold_start", lambda r, *a: given.append(r) or split(r, *a))
    monkeypatch.setattr(worlds, "release", lambda *frames: gone.extend(frames))
    w, users, hidden = worlds.cold(spark, SMALL, 5)
    assert getattr(given[0], "_stage_path", None) and gone == given
    rows = lambda df: sorted(map(tuple, df.select("user", "item", "stars", "part").collect()))
    assert rows(w.split) == rows(split(worlds.ratings.dense(spark, SMALL))) and hidden.count()
