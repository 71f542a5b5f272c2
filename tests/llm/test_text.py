"""Quality, language, personal data, sharding."""

import hashlib
import random
import re
from collections import Counter

import pytest
from pyspark.sql import functions as F

from bridgerec.llm import language, pii, quality, sharding

CLEAN = ["the river runs by the old mill and the road goes on over the hill to the next town, where people live.", "She said that it was late. They walked home, and nobody spoke until the lamps were lit again."]
ODD = ["", None, " \n\t ", "a b c d e " * 3, "one line here\none line here\n\none line here", "x#y $z | & * < > %", "w " * 30_000, "tab\tand\x0bfeed\x0c", "é ü ß joined", "same words again " * 4]


def brute(t):
    t = t or ""
    w = [x for x in re.split(r"[\x20\x09-\x0D]+", t) if x]
    seen, dup = set(), 0
    for line in t.split("\n"):
        if re.search(r"[^\x20\x09-\x0D]", line):
            dup += line in seen
            seen.add(line)
    runs = [tuple(w[i : i + 5]) for i in range(len(w) - 4)]
    c, cov = Counter(runs), set()
    for i, x in enumerate(runs):
        if c[x] > 1:
            cov.update(range(i, i + 5))
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), dup, len(cov), len(w) < 10 or 100 * len(cov) > 20 * len(w)


def test_base_rules_and_ratio(spark, docs):
    rng = random.Random(1)
    vocab = "the river runs by old mill and road goes over hill to next town where people live".split()
    prose = [" ".join(rng.choice(vocab) for _ in range(60)).capitalize() + "." for _ in range(60)]
    junk = [" ".join(rng.choice(vocab) + rng.choice(["%%%", "###", "***"]) for _ in range(60)) for _ in range(20)]
    ts = ODD + prose + junk
    labels = spark.createDataFrame([(len(ODD) + i, 1, 0) for i in range(30)] + [(len(ODD), 1, 0), (None, 1, 0), (5, None, None)], "doc_id long, quality int, toxic int")
    d = docs(ts).withColumn("kept", F.lit("x"))
    rows = {r.doc_id: r for r in quality.rate(d, quality.fit(d, labels)).collect()}
    for i, t in enumerate(ts):
        r = rows[i]
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) == brute(t), t
    first = len(ODD)
    assert all(rows[first + i].kept for i in range(60)) and not any(rows[first + 60 + i].kept for i in range(20))
    assert quality.rate(docs([]), quality.fit(docs([]), labels.limit(0))).count() == 0


def test_words_and_toxic_labels(spark, docs):
    """Prose of the same shapes is told apart by its words where the target has them; a language without labels is left alone."""
    rng = random.Random(11)
    good, spam = "river mill road hill town people lamps night home morning garden window".split(), "casino bonus jackpot winner prize lucky credit cheap loans click offer deals".split()
    other = "fluss haus weg berg stadt leute lampe nacht heim morgen garten fenster".split()

    def prose(*w):
        pool = [x for part in w for x in part]
        return " ".join(rng.choice(pool) for _ in range(80)) + "."

    ts = [prose(good) for _ in range(120)] + [prose(good, spam) for _ in range(8)] + [prose(spam, spam, spam, good) for _ in range(60)] + [prose(other) for _ in range(60)]
    labels = spark.createDataFrame([(i, 1, 0) for i in range(60)] + [(i, 1, 0) for i in range(120, 128)] + [(i, 1, 1) for i in range(128, 188)], "doc_id long, quality int, toxic int")
    assert {r.doc_id for r in quality.trusted_ids(labels).collect()} == {*range(60), *range(120, 128)}
    rows = {r.doc_id: r.score for r in quality.rate(docs(ts), quality.fit(docs(ts), labels)).collect()}
    middle = lambda ids: sorted(rows[i] for i in ids)[len(ids) // 2]
    assert middle(range(128, 188)) < middle(range(188, 248)) - 5000 and middle(range(128, 188)) < middle(range(60)) - 5000
    assert quality.rate(docs(ts), quality.fit(docs(ts), labels)).where("doc_id >= 188 and not kept").count() == 0


def test_quality_target_is_every_trusted_document(spark):
    labels = spark.range(20_500).select(F.col("id").alias("doc_id"), F.lit(1).alias("quality"), F.lit(0).alias("toxic"))
    assert quality.trusted_ids(labels).count() == 20_500


def test_language(docs):
    rng = random.Random(2)
    words = {"en": "the and that with from have this will your which".split(), "de": "der und nicht eine werden durch über auch nach".split(), "fr": "les une dans pour pas est avec plus être même".split()}
    def make(k):
        return " ".join(rng.choice(words[k]) for _ in range(40))

    train = docs([(i, make(k), k) for i, k in enumerate(list(words) * 30)])
    model = language.learn(train)
    test = [(i, make(k), k) for i, k in enumerate(list(words) * 10)] + [(100, None, "en"), (101, "123 !!", "en"), (102, "", None)]
    got = {r.doc_id: r for r in language.identify(docs(test).withColumn("score", F.lit(1)), model).collect()}
    assert sum(got[i].lang_pred == k for i, _, k in test[:30]) >= 29
    assert all(got[i].lang_pred == "und" and not got[i].accepted and got[i].score == 0 for i in (100, 101, 102))
    assert all(0 <= r.score <= 1 for r in got.values())
    assert language.learn(docs([(1, "text", None)])) == {} and language.identify(docs(["text"]), {}).first().lang_pred == "und"


def test_language_sample_and_odd_rows(docs):
    """Learning takes stretches of the whole of long texts, counts repeated rows once, and has no limit that raises."""
    en, de = "the and that with from have this will your which ", "der und nicht eine werden durch nach haus fluss weg "
    long = "x " * 40_000 + en * 4_000
    rows = [(i, en * 20, "en") for i in range(20)] + [(i, de * 20, "de") for i in range(20, 40)]
    model = language.learn(docs([*rows, *rows[:5], (50, long, "zz"), (None, "kein id", "de"), (51, None, "en"), (52, "", "en")]))
    assert set(model) == {"de", "en", "zz"} and b"which" in model["zz"] and all(len(v) <= language.DICTIONARY for v in model.values())
    many = language.learn(docs([(i, f"{en} {i}", f"l{i:03}") for i in range(language.LANGUAGES + 9)]))
    assert len(many) == language.LANGUAGES and min(many) == "l000"
    same = {"aa": model["en"], "bb": model["en"]}
    got = [(r.lang_pred, r.score, r.accepted) for r in language.identify(docs([en, en]), same).collect()]
    assert got == [("aa", 0.0, False)] * 2  # a tie goes to the first name, and is no clear language
    assert language.identify(docs([de * 30_000]), model).first().lang_pred == "de"
    assert language.identify(docs([]), model).count() == 0 and language.learn(docs([])) == {}


def brute_language(model, text):
    """Sizes by plain calls on the folded text, window by window."""
    import zstandard

    low = "".join(c.lower() if c.lower() in "abcdefghijklmnopqrstuvwxyz" or ord(c) > 127 else " " for c in text)
    raw = re.sub(" +", " ", low).encode()
    sizes = {}
    for k, d in sorted(model.items()):
        c = zstandard.ZstdCompressor(level=language.LEVEL, dict_data=zstandard.ZstdCompressionDict(d, dict_type=zstandard.DICT_TYPE_RAWCONTENT), write_content_size=False, write_checksum=False, write_dict_id=False)
        sizes[k] = sum(len(c.compress(raw[i : i + language.WINDOW])) for i in range(0, len(raw), language.WINDOW))
    best = min(sizes, key=lambda k: (sizes[k], k))
    return best, 1 - sizes[best] / min(v for k, v in sizes.items() if k != best)


def test_language_equals_brute_force(docs):
    rng = random.Random(5)
    words = {"en": "the and that with from have this will your which".split(), "de": "der und nicht eine werden durch über auch nach straße".split()}
    texts = [(i, ", ".join(rng.choice(words[k]) for _ in range(rng.choice([5, 60, 3000]))).capitalize(), k) for i, k in enumerate(["en", "de"] * 12)]
    model = language.learn(docs(texts))
    for r in language.identify(docs(texts), model).collect():
        best, score = brute_language(model, r.text)
        assert (r.lang_pred, r.score) == (best, pytest.approx(score))


PLAIN = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def luhn_ok(x):
    return sum(d if i % 2 == 0 else (2 * d - 9 if d > 4 else 2 * d) for i, d in enumerate(map(int, reversed(x)))) % 10 == 0


def plain_spans(t):
    def ok(k, m):
        g = re.sub("[^0-9]", "", m)
        if k == "ip":
            return all(int(p) <= 255 for p in m.split("."))
        return k == "email" or (9 <= len(g) <= 15 if k == "phone" else 12 <= len(g) <= 19 and luhn_ok(g))

    return sorted((m.start(), i, f"{k}:{m.start()}:{m.end()}") for i, (k, p) in enumerate(PLAIN.items()) for m in re.finditer(p, t) if ok(k, m.group()))


def test_personal_data_equals_plain_patterns(docs):
    rng = random.Random(4)
    bits = ["a@b.c", "a@b.c_d@e.f", "x%y@z-1.example.com.", "1.2.3.4", "1.2.3.4.5.6.7.8", "256.1.1.1", "000.01.1.255", "4111 1111 1111 1111", "4111-1111-1111-1112", "+1 (499) 555-6503", "+12", "+49 30 1234567 ", "é", "😀", " ", "\n", "@", "..", "9" * 25, "- -", "+", "card "]
    ts = ["".join(rng.choice(bits) for _ in range(rng.randint(1, 12))) for _ in range(400)] + ["", None, "a" * 50_000, "1 " * 20_000, "7" * 40_000, "a." * 20_000 + "@", "+1" + " " * 30_000]
    got = {r.doc_id: r for r in pii.find_spans(docs(ts).withColumn("pii", F.lit(0))).select("doc_id", pii.listed(F.filter("pii", lambda s: s["kind"].isin(*pii.BASE))).alias("s")).collect()}
    for i, t in enumerate(ts):
        assert got[i].s == ",".join(x for *_, x in plain_spans(t or "")), (t or "")[:80]


def test_checksums_context_and_redaction(docs):
    ts = ["pay DE89 3704 0044 0532 0130 00 now", "pay DE89 3704 0044 0532 0130 01 now", "call 555-123-4567 today", "part 555-123-4567 today", "mail é a@b.cd and 1.2.3.4"]
    rows = pii.redact(pii.find_spans(docs(ts))).orderBy("doc_id").collect()
    assert [[s.kind for s in r.pii] for r in rows[:4]] == [["iban"], [], ["local_phone"], []]
    assert rows[4].text == "mail é [EMAIL] and [IP]" and rows[1].text == ts[1]


def test_table_is_fair_and_steady():
    names = [f"s{i}" for i in range(10)]
    full, less = sharding.fill(names, 1009), sharding.fill(names[:-1], 1009)
    n = Counter(full)
    assert max(n.values()) - min(n.values()) <= 1
    stay = sum(a == b for a, b in zip(full, less, strict=True) if a != 9)
    assert stay > 0.8 * (1009 - n[9])
    with pytest.raises(ValueError):
        sharding.fill(names, 1000)


def test_table_equals_literal_turns():
    """Every shard's whole preference list, written down; they claim in turn."""
    names, slots = [f"node{i}" for i in range(7)], 101
    lists = []
    for n in names:
        first, step = (int(hashlib.md5(f"{w}|{n}".encode()).hexdigest()[:12], 16) for w in ("first", "step"))
        lists.append([(first + j * (step % (slots - 1) + 1)) % slots for j in range(slots)])
        assert sorted(lists[-1]) == list(range(slots))
    owner, turn = {}, 0
    while len(owner) < slots:
        shard = turn % len(names)
        owner[next(s for s in lists[shard] if s not in owner)] = shard
        turn += 1
    assert sharding.fill(names, slots) == [owner[s] for s in range(slots)]


def test_sharding_empty(docs):
    assert sharding.assign(docs([])).count() == 0


def test_sharding_rows(docs):
    d = docs([(1, "a", "en"), (None, "b", "en"), (1, "c", "en")]).withColumn("slot", F.lit(9))
    rows = sharding.assign(d).collect()
    owner = sharding.fill([f"shard-{i}" for i in range(sharding.SHARDS)])
    for r in rows:
        slot = int(hashlib.md5(("" if r.doc_id is None else str(r.doc_id)).encode()).hexdigest()[:12], 16) % sharding.SLOTS
        assert (r.slot, r.shard) == (slot, owner[slot])
    assert len(rows) == 3 and "Python" not in sharding.assign(d)._jdf.queryExecution().toString().replace("PythonRDD", "")


def test_pii_context_on_both_sides(docs):
    """Context is counted by position in the whole text, not from the match before."""
    a, b, c = "555-123-4567", "555-987-6543", "555-222-3333"
    far = "x" * 26
    texts = {
        f"call {a} or {b}": [a, b], f"phone: {a}, {b}, {c}": [a, b, c], f"{a} (phone)": [a], f"{a} or {b} (fax)": [a, b], f"{a} or {b}": [],
        f"call {far} {a} {b}": [a], f"{a} {b} {far}{far} fax": [], f"{a}{' ' * 37}tel": [a], f"{a}{' ' * 38}tel": [], f"tel{' ' * 37}{a}": [a], f"tel{' ' * 38}{a}": [], f"xtel{' ' * 37}{a}": [],
    }
    got = {r.text: [r.text[s.start : s.end] for s in r.pii if s.kind == "local_phone"] for r in pii.find_spans(docs(list(texts))).collect()}
    assert got == texts


def test_pii_many_matches(docs):
    """A hundred thousand matches in one text; the cost grows with their count, not with its square."""
    import time

    n = 100_000
    ts = ["1.2.3.4 " * n, "é a@b.cd, " * 20_000, "", None, "1.2.3.4", "1.2.3.4"]
    began = time.time()
    rows = {r.doc_id: r for r in pii.redact(pii.find_spans(docs(ts))).select("doc_id", "text", F.size("pii").alias("n"), F.get("pii", F.size("pii") - 1).alias("last")).collect()}
    assert time.time() - began < 120
    assert rows[0].n == n and rows[0].last.end == 8 * n - 1 and rows[0].text == "[IP] " * n
    assert rows[1].n == 20_000 and rows[1].text == "é [EMAIL], " * 20_000
    assert (rows[2].text, rows[3].text, rows[4].text) == ("", None, "[IP]") and rows[4].text == rows[5].text


def test_redaction_across_blocks_and_overlaps(docs):
    rng = random.Random(9)
    bits = ["a@1.2.3.4", "x" * 700, "😀é" * 400, " ", "+1 4111 1111 1111 1111 ", "1.2.3.4", "call 555-123-4567", "me@host.org"]
    ts = ["".join(rng.choice(bits) for _ in range(rng.randint(1, 14))) for _ in range(60)]
    for r in pii.redact(pii.find_spans(docs(ts).withColumn("whole", F.col("text")))).collect():
        out, at = [], 0
        for s in r.pii:
            if s.start >= at:
                out += [r.whole[at : s.start], f"[{s.kind.upper()}]"]
            at = max(at, s.end)
        assert r.text == "".join(out) + r.whole[at:]


def test_pii_empty_table(spark, docs):
    assert pii.redact(pii.find_spans(docs([]))).count() == 0
