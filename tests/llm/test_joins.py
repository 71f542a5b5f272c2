"""Similarity joins against brute force; the pipeline against its operators' rules."""

import random
import re
from itertools import combinations
from pathlib import Path

import numpy as np
import pytest
from pyspark.sql import functions as F

from bridgerec.llm import embedding_dedup, ngram_join
from bridgerec.llm.common import connected_components, stage_root, stars


def components(ids, links):
    up = {i: i for i in ids}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in links:
        a, b = root(a), root(b)
        up[max(a, b)] = min(a, b)
    return {i: root(i) for i in ids}


def test_components(spark):
    rng = random.Random(1)
    links = [(rng.randint(0, 300), rng.randint(0, 300)) for _ in range(200)] + [(i, i + 1) for i in range(400, 460)] + [(5, 5)]
    got = {r.id: r.component_id for r in connected_components(spark.createDataFrame(links, "a long, b long")).collect()}
    want = components({x for p in links for x in p}, links)
    assert got == {i: want[i] for p in links for i in p if any(i in q and q[0] != q[1] for q in links)}


def test_components_take_few_steps(spark):
    """Tasks make their links to stars first, so that a long chain is settled in two rounds: each round is several plans on the driver."""
    root = Path(stage_root(spark).removeprefix("file://"))
    before = set(root.glob("cc-*"))
    got = connected_components(spark.range(0, 2000, 1, 4).select(F.col("id").alias("a"), (F.col("id") + 1).alias("b"))).collect()
    assert {(r.id, r.component_id) for r in got} == {(i, 0) for i in range(2001)}
    assert len(set(root.glob("cc-*")) - before) <= 5
    a, b = (x.tolist() for x in stars(np.array([9, 7, 4, 20]), np.array([7, 3, 4, 21])))
    assert sorted(zip(a, b, strict=True)) == [(3, 7), (3, 9), (20, 21)]


def shingles(t, k):
    w = [x for x in re.split(r"[\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m.group().lower(), t or "")) if x]
    return {tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else ({tuple(w)} if w else set())


def variants(n, seed):
    """Families of texts with a few changed words, copies, a passage that many share, and odd rows."""
    rng = random.Random(seed)
    vocab = [f"w{i}" for i in range(400)]
    passage = [rng.choice(vocab) for _ in range(20)]
    out = []
    while len(out) < n:
        base = [rng.choice(vocab) for _ in range(rng.randint(3, 60))]
        for _ in range(rng.choice([1, 1, 2, 5])):
            t = list(base)
            for _ in range(rng.randint(0, 3)):
                t[rng.randrange(len(t))] = rng.choice(vocab)
            out.append(" ".join(t + (passage if rng.random() < 0.3 else [])))
    hot = [rng.choice(vocab) for _ in range(50)]
    for _ in range(n // 4):
        t = list(hot)
        t[rng.randrange(50)] = rng.choice(vocab)
        out.append(" ".join(t))
    return [*out, "", None, " \t", "One", "one", "ONE two", "one TWO", "É", "é", "a b c d", "a b c d", "x " * 3000]


@pytest.mark.parametrize("width, percent, small", [(4, 85, False), (4, 85, True), (5, 80, True)])
def test_ngram_join_equals_brute_force(docs, monkeypatch, width, percent, small):
    if small:  # the hot lists' way, with many blocks
        monkeypatch.setattr(ngram_join, "LIST", 2)
        monkeypatch.setattr(ngram_join, "BLOCK", 7)
    ts = variants(120, 3)
    sets = [shingles(t, width) for t in ts]
    links = [(i, j) for i, j in combinations(range(len(ts)), 2) if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= percent * len(sets[i] | sets[j])]
    want = components(range(len(ts)), links)
    d = docs(ts).withColumn("n_shingles", F.lit("clash"))
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in ngram_join.similar_documents(d, width=width, percent=percent).collect()}
    assert got == {i: (len(sets[i]), want[i]) for i in range(len(ts))}


def test_join_odd_tables(docs):
    assert ngram_join.similar_documents(docs([])).count() == 0
    rows = sorted(map(tuple, ngram_join.similar_documents(docs([(1, "a b c d e", "en"), (1, "a b c d e", "en"), (None, "a b c d e", "en"), (4, "A B c d e", None)])).collect()), key=str)
    assert rows == sorted([(1, 2, 1), (1, 2, 1), (4, 2, 1), (None, 2, None)], key=str)


def test_divide_skip_finds_every_link():
    rng = np.random.RandomState(5)
    base = [np.unique(rng.randint(0, 500, 60)).astype(np.uint64) for _ in range(8)]
    sets = []
    for b in base:
        for _ in range(6):
            drop = rng.rand(len(b)) > 0.06
            sets.append(np.unique(np.append(b[drop], rng.randint(0, 500, 2).astype(np.uint64))))
    for first in (0, 20):
        links = [(i, j) for i, j in combinations(range(len(sets)), 2) if (not first or i < first <= j) and 100 * len(np.intersect1d(sets[i], sets[j])) >= 85 * len(np.union1d(sets[i], sets[j]))]
        assert components(range(len(sets)), ngram_join.divide_skip(sets, first, 85)) == components(range(len(sets)), links) and links
        known = np.arange(len(sets)) // 6
        new = ngram_join.divide_skip(sets, first, 85, known)
        same = [(i, j) for i, j in combinations(range(len(sets)), 2) if known[i] == known[j]]
        assert components(range(len(sets)), new + same) == components(range(len(sets)), links + same) and not any(known[i] == known[j] for i, j in new)


def test_vectors_equal_brute_force(spark):
    rng = np.random.RandomState(2)
    rows = []
    for i in range(300):
        rows.append((i, rng.randn(16).astype(np.float32).tolist(), int(i % 3)))
    for i in range(300, 420):  # one crowd, and pairs
        x = np.array(rows[0][1]) if i < 380 else np.array(rows[i - 200][1])
        rows.append((i, (x * rng.uniform(0.5, 2) + rng.randn(16) * 0.03).astype(np.float32).tolist(), 0 if i < 380 else rows[i - 200][2]))
    rows += [(420, None, 1), (421, [0.0] * 16, 1), (422, [float("nan")] + [1.0] * 15, 1), (423, rows[1][1], None), (424, rows[1][1][:8], 1), (None, rows[1][1], 1), (425, [None] * 16, 1), (299, rows[299][1], rows[299][2])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int")
    live = [r for r in rows[:420]]
    x = np.array([r[1] for r in live], float)
    x /= np.linalg.norm(x, axis=1)[:, None]
    links = [(i, j) for i, j in combinations(range(420), 2) if live[i][2] == live[j][2] and x[i] @ x[j] >= 0.98]
    want, n = components(range(420), links), np.bincount(np.array(links).ravel(), minlength=426)
    assert len(links) > 2000
    out = embedding_dedup.near_duplicates(df.withColumn("kept", F.lit(1))).collect()
    assert len(out) == len(rows)
    for r in out:
        if r.vec_id is None:
            assert (r.n_links, r.component_id, r.kept) == (0, None, True)
        else:
            assert (r.n_links, r.component_id, r.kept) == (n[r.vec_id], want.get(r.vec_id, r.vec_id), want.get(r.vec_id, r.vec_id) == r.vec_id), r.vec_id
    assert embedding_dedup.near_duplicates(df.limit(0)).count() == 0


def brute_vectors(rows):
    x = np.array([r[1] for r in rows], float)
    x /= np.linalg.norm(x, axis=1)[:, None]
    links = [(i, j) for i, j in combinations(range(len(rows)), 2) if rows[i][2] == rows[j][2] and x[i] @ x[j] >= 0.98]
    want, n = components(range(len(rows)), links), np.bincount(np.array(links).ravel(), minlength=len(rows))
    return {r[0]: (n[i], rows[want[i]][0], want[i] == i) for i, r in enumerate(rows)}


def dedup(spark, rows, **more):
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int")
    return {r.vec_id: (r.n_links, r.component_id, r.kept) for r in embedding_dedup.near_duplicates(df, **more).collect()}


def pair_at(cos):
    """Two directions of 16 numbers with this cosine."""
    a, b = np.eye(16)[0], np.eye(16)[1]
    return a, cos * a + np.sqrt(1 - cos * cos) * b


@pytest.mark.parametrize("copies", [True, False])
def test_saturated_groups_are_linked(spark, copies):
    """Full lists of a vector's own group hide the links to the other group."""
    rng = np.random.RandomState(4)
    rows = []
    for centre in pair_at(0.985):
        for _ in range(14):
            rows.append((len(rows), (centre if copies else centre + rng.randn(16) * 1e-4).tolist(), 0))
    want = brute_vectors(rows)
    assert {w[:2] for w in want.values()} == {(27, 0)}
    assert dedup(spark, rows) == want


def test_audit_sees_small_groups_beside_a_hot_one(spark, monkeypatch):
    """Pairs that the lists lost are 60 of 3,600 links: too few to show in a recall by links."""
    rng = np.random.RandomState(6)
    hot = rng.randn(16)
    rows = [(i, (hot + rng.randn(16) * 0.01).tolist(), 0) for i in range(60)]
    for i in range(60, 120, 2):
        x = rng.randn(16)
        rows += [(i, x.tolist(), 0), (i + 1, (x + rng.randn(16) * 0.01).tolist(), 0)]
    first = embedding_dedup.first_entries
    monkeypatch.setattr(embedding_dedup, "first_entries", lambda *a: first(*a).where("vec_id < 60 and near < 60"))
    monkeypatch.setattr(embedding_dedup, "descend", lambda *_: spark.createDataFrame([], embedding_dedup.ENTRY))
    assert dedup(spark, rows, rounds=1) == brute_vectors(rows)


def test_clumps_joined_by_few_links(spark):
    """Pairs of clumps whose own vectors fill every list; a few links lead from one to the other."""
    rng = np.random.RandomState(1)
    rows = []
    for _ in range(12):
        a, b = rng.randn(2, 64)
        a /= np.linalg.norm(a)
        b -= (b @ a) * a
        b /= np.linalg.norm(b)
        for centre in (a, 0.9815 * a + np.sqrt(1 - 0.9815**2) * b):
            rows += [(len(rows) + k, (centre + rng.randn(64) * 0.010).tolist(), 0) for k in range(25)]
    rows += [(len(rows) + k, rng.randn(64).tolist(), 0) for k in range(400)]
    want = brute_vectors(rows)
    assert 7200 < sum(n for n, *_ in want.values()) // 2 < 8000
    assert dedup(spark, rows) == want


def test_no_links_and_odd_lengths(spark):
    rng = np.random.RandomState(3)
    rows = [(i, rng.randn(8 if i % 2 else 16).tolist(), 0) for i in range(100)]
    assert dedup(spark, rows) == {i: (0, i, True) for i in range(100)}
    twins = [(0, [1e-20, 1e-20], 0), (1, [2e20, 2e20], 0), (2, [1.0, 1.0], 1), (3, [], 0)]
    assert dedup(spark, twins) == {0: (1, 0, True), 1: (1, 0, False), 2: (0, 2, True), 3: (0, 3, True)}


def test_audit_needs_evidence():
    enough = embedding_dedup.enough
    assert not enough({0: (10_000, 256, [])}, 0.98) and enough({0: (256, 256, [])}, 0.98)
    assert enough({0: (900, 100, []), 1: (100, 100, [0] * 100)}, 0.98)
    assert not enough({0: (900, 100, [1]), 1: (100, 100, [0] * 100)}, 0.98)
    assert not enough({1: (100, 100, [0] * 90 + [1] * 10), 12: (5000, 100, [0] * 100)}, 0.98)


def test_pipeline(spark, tmp_path):
    import corpus_pipeline as cp

    rng = random.Random(8)
    vocab = {"en": "the and that with from have this will your which people river".split(), "de": "der und nicht eine werden durch über auch nach haus fluss".split()}
    def prose(k):
        return " ".join(rng.choice(vocab[k]) for _ in range(80)).capitalize() + "."

    good = [(i, prose(k), k) for i, k in enumerate(["en", "de"] * 20)]
    rows = [*good, (100, good[0][1], "en"), (101, good[1][1] + " ende", "de"), (102, "short text", "en"), (103, None, None), (104, prose("en") + " write a@b.cd now", "en"), *[(200 + i, prose("en").replace(" ", "%%% "), "en") for i in range(10)], (5, good[5][1], "de")]
    docs = spark.createDataFrame([(i, t, k, "s", len(t or "")) for i, t, k in rows], "doc_id long, text string, lang string, source string, n_chars long")
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(i, 1, 0) for i in range(0, 40, 2)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    kept = docs
    for name, stage in cp.STAGES[:-1]:
        kept = stage(spark, kept, str(tmp_path))
        assert kept.columns == docs.columns, name
    text = {r.doc_id: r.text for r in kept.collect()}
    assert sorted(text) == [*range(40), 104] and text[104].endswith("write [EMAIL] now")
    packed = cp.run(spark, str(tmp_path)).collect()
    assert {r.doc_id for r in packed} == set(text) and kept.count() == len(text)


def test_pipeline_odd_rows(spark, tmp_path):
    """Clashing columns stay as they are; rows of one doc_id with different texts are not lost; nulls, copies and no rows."""
    import corpus_pipeline as cp

    rng = random.Random(9)
    words = "the and that with from have this will your which people river".split()
    text = [" ".join(rng.choice(words) for _ in range(80)).capitalize() + "." for _ in range(30)]
    rows = [(i, t) for i, t in enumerate(text[:20])] + [(3, text[20]), (3, text[3]), (3, text[3]), (None, text[21]), (None, None), (7, None), (40, "word " * 60_000), (41, text[22] + " It will. " * 3)]
    names = ["goes", "__goes", "kept", "score", "carried", "id", "nth", "pii", "n_words", "accepted", "component_id", "row_id", "length", "piece"]
    docs = spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    docs = docs.withColumns({n: F.concat(F.lit(n), F.coalesce(F.col("doc_id").cast("string"), F.lit("-"))) for n in names})
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(i, 1, 0) for i in range(0, 20, 2)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    kept = docs
    for name, stage in cp.STAGES[:-1]:
        kept = stage(spark, kept, str(tmp_path))
        assert kept.columns == docs.columns and kept.dtypes == docs.dtypes, name
    got = kept.collect()
    assert sorted((r.doc_id, r.text) for r in got if r.doc_id is not None and r.doc_id < 40) == sorted([(i, t) for i, t in enumerate(text[:20])] + [(3, text[20])])
    assert [r.text for r in got if r.doc_id is None] == [text[21]]
    for r in got:
        assert all(r[n] == n + ("-" if r.doc_id is None else str(r.doc_id)) for n in names)
    assert {r.doc_id for r in cp.run(spark, str(tmp_path)).collect()} == {r.doc_id for r in got}
    docs.limit(0).write.parquet(f"{tmp_path}/none/documents.parquet")
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/none/labels.parquet")
    assert cp.run(spark, f"{tmp_path}/none").count() == 0


def test_long_lists_with_strangers(docs, monkeypatch):
    """A passage that is almost all of many texts, in groups that link and in texts that don't."""
    monkeypatch.setattr(ngram_join, "LIST", 4)
    monkeypatch.setattr(ngram_join, "BLOCK", 6)
    rng = random.Random(12)
    passage = [f"p{i}" for i in range(40)]
    ts = []
    for g in range(6):
        tail = [f"g{g}x{i}" for i in range(5)]
        for _ in range(9):
            t = passage[: 40 - g] + tail
            t[rng.randrange(len(t))] = f"r{rng.randrange(10**6)}"
            ts.append(" ".join(t))
    ts += [" ".join(passage[a : a + 30]) for a in range(10)]
    sets = [shingles(t, 4) for t in ts]
    links = [(i, j) for i, j in combinations(range(len(ts)), 2) if 100 * len(sets[i] & sets[j]) >= 85 * len(sets[i] | sets[j])]
    want = components(range(len(ts)), links)
    assert 3 < len(set(want.values())) < len(ts)
    assert {r.doc_id: r.component_id for r in ngram_join.similar_documents(docs(ts)).collect()} == want
