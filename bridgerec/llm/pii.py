"""Personal data by patterns, checksums and context words; DataFrame functions only.

A pattern proposes spans of each kind, leftmost and without overlap within
the kind. Validators confirm them: parts of an address, the Luhn sum, the
count of digits, the mod-97 remainder. Words of the kind within
``CONTEXT_CHARS`` before or after a span raise its score, whatever else is
matched between; a span counts from ``MIN_SCORE`` on. The four base kinds
count by themselves; a bank account number needs its remainder, a number
without country code its context word.

A pattern can only start where a run of its characters starts or where the
match before ended, and its parts are possessive. So a search is linear in
the text and needs no stack, whatever the run's length; it finds what the plain
pattern finds, as a plain match from inside a run would also start at the run.

Positions are code points, ends exclusive. They come from the lengths of the
matches and of the text between them, summed up in as many passes as their
count has binary digits. Defined results: null text is empty and has no spans;
spans of different kinds may overlap and all stay; repeated rows each get a row.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from .common import table, without

#: Kinds in order, with pattern, prior score and context words.
KINDS = {
    "email": (r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++", 0.9, "mail|contact|write"),
    "ip": (r"(?:(?<![0-9])|\G)[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++", 0.6, "ip|host|server|address"),
    "card": (r"[0-9](?:[\x20-]?[0-9])++", 0.8, "card|visa|credit|pay"),
    "phone": (r"\+[0-9][\x20().0-9-]+[0-9]", 0.7, "phone|tel|call|mobile|fax"),
    "iban": (r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?:[A-Z0-9]{11,30}|(?:\x20[A-Z0-9]{4}){2,7}(?:\x20[A-Z0-9]{1,3})?)(?![A-Za-z0-9])", 0.9, "iban|account|bank|konto|compte|cuenta"),
    "local_phone": (r"(?<![0-9+(])\(?[0-9]{3}\)?[\x20.-][0-9]{3}[.-][0-9]{4}(?![0-9])", 0.3, "phone|tel|call|mobile|fax"),
}
BASE = ("email", "ip", "card", "phone")
MIN_SCORE, CONTEXT_BONUS, CONTEXT_CHARS = 0.5, 0.3, 40
#: A character that every match of the kind has; where a text lacks it, its pattern isn't tried.
NEEDS = {"email": "@", "ip": ".", "phone": "+"}
#: Characters of a block when a text is put together anew.
TEXT_BLOCK = 1000


def luhn(digits: Column) -> Column:
    """Whether the digits' Luhn sum ends in 0."""

    def term(i: Column) -> Column:
        d = F.ascii(F.substring(digits, -i, F.lit(1))) - 48
        return F.when(i % 2 == 1, d).otherwise(F.when(d > 4, d * 2 - 9).otherwise(d * 2))

    return F.aggregate(F.sequence(F.lit(1), F.length(digits)), F.lit(0), lambda acc, i: acc + term(i)) % 10 == 0


def mod97(account: Column) -> Column:
    """Whether the account number's remainder is 1: its first four characters go last, letters count from 10."""
    turned = F.concat(F.substring(account, F.lit(5), F.length(account)), F.substring(account, 1, 4))

    def step(acc: Column, c: Column) -> Column:
        v = F.ascii(c)
        return F.when(v >= 65, (acc * 100 + v - 55) % 97).otherwise((acc * 10 + v - 48) % 97)

    return F.aggregate(F.split(turned, ""), F.lit(0), lambda acc, c: F.when(c == "", acc).otherwise(step(acc, c))) == 1


def valid(kind: str, found: Column) -> Column:
    digits = F.regexp_replace(found, "[^0-9]", "")
    if kind == "ip":
        small = lambda p: F.coalesce(F.regexp_replace(p, "^0+(?=[0-9])", "").try_cast("int") <= 255, F.lit(False))
        return F.forall(F.split(found, r"\."), small)
    if kind == "card":
        return F.length(digits).between(12, 19) & luhn(digits)
    if kind == "phone":
        return F.length(digits).between(9, 15)
    if kind == "iban":
        account = F.replace(found, F.lit(" "), F.lit(""))
        return F.length(account).between(15, 34) & mod97(account)
    return F.lit(True)


def running(values: Column, merge) -> Column:
    """Running totals of an array under ``merge``: every pass doubles how far back an element has looked."""
    far = F.transform(F.sequence(F.lit(0), F.ceil(F.log2(F.size(values) + F.lit(1.0))).cast("int")), lambda k: F.pow(F.lit(2.0), k).cast("int"))

    def double(now: Column, d: Column) -> Column:
        return F.transform(now, lambda x, i: merge(x, F.coalesce(F.get(now, i - d), F.lit(0))))

    return F.aggregate(far, values, double)


def located(kind: str, matches: Column, gaps: Column) -> Column:
    """Spans of confirmed matches. gaps[i] is the text between match i - 1 and match i.

    Ends are running totals of the lengths of gaps and matches. Context is put together from gaps and
    matches near by, so that its cost does not grow with the text. It holds one character more than a
    word may start at, as \\b needs it.
    """
    most = CONTEXT_CHARS + 1
    rank = list(KINDS).index(kind)
    _, prior, words = KINDS[kind]

    def before_piece(j: Column) -> Column:
        return F.concat(F.right(F.get(matches, j - 1), F.lit(most)), F.right(F.get(gaps, j), F.lit(most)))

    def after_piece(j: Column) -> Column:
        return F.concat(F.left(F.get(gaps, j), F.lit(most)), F.coalesce(F.left(F.get(matches, j), F.lit(most)), F.lit("")))

    def span(end: Column, i: Column) -> Column:
        found = F.get(matches, i)
        # A gap that is long enough is the context; else the matches and gaps beyond it are taken in, each at least a character.
        earlier = F.sequence(F.greatest(F.lit(1), i - most), i)
        joined = F.when(i > 0, F.array_join(F.transform(earlier, before_piece), "")).otherwise("")
        short = F.when(i <= most, F.concat(F.lit(" "), F.right(F.get(gaps, F.lit(0)), F.lit(most)))).otherwise("")
        near_gap = F.right(F.get(gaps, i), F.lit(most))
        before = F.when(F.length(near_gap) >= most, near_gap).otherwise(F.right(F.concat(short, joined), F.lit(most)))
        next_gap = F.left(F.get(gaps, i + 1), F.lit(most))
        later = F.sequence(i + 1, F.least(i + most, F.size(matches)))
        rest = F.when(F.length(next_gap) >= most, next_gap).otherwise(F.array_join(F.transform(later, after_piece), ""))
        after = F.concat(F.right(found, F.lit(1)), F.left(rest, F.lit(CONTEXT_CHARS)))
        word = rf"(?s).\b(?:{words})"
        near = F.lower(before).rlike(word) | F.lower(after).rlike(word)
        score = F.least(F.lit(1.0), F.lit(prior) + F.when(near, F.lit(CONTEXT_BONUS)).otherwise(F.lit(0.0)))
        return F.struct((end - F.length(found)).alias("start"), F.lit(rank).alias("rank"), end.alias("end"), score.alias("score"), found.alias("found"))

    ends = running(F.zip_with(F.slice(F.transform(gaps, F.length), F.lit(1), F.size(matches)), F.transform(matches, F.length), lambda g, m: g + m), lambda x, y: x + y)
    return F.filter(F.transform(ends, span), lambda s: (s["score"] >= MIN_SCORE) & valid(kind, s["found"]))


def find_spans(df: DataFrame, text: str = "text", keep_found: bool = False) -> DataFrame:
    """``df`` plus ``pii``: spans (start, rank, end, score, kind) by start, then kind as listed."""
    df = without(df, ["pii", *(f"__pii_{k}" for k in KINDS)])
    whole = F.coalesce(F.col(text), F.lit(""))
    # Matches and gaps are columns of their own, so that each pattern runs once a text.
    for kind, (pattern, _, _) in KINDS.items():
        hit = whole.rlike(pattern)
        if kind in NEEDS:
            hit = F.contains(whole, F.lit(NEEDS[kind])) & hit
        both = F.struct(F.regexp_extract_all(whole, F.lit(pattern), F.lit(0)).alias("m"), F.split(whole, pattern, -1).alias("g"))
        df = df.withColumn(f"__pii_{kind}", F.when(hit, both))
    none = F.array().cast("array<struct<start:int,rank:int,end:int,score:double,found:string>>")
    parts = [F.coalesce(F.when(F.col(f"__pii_{k}").isNotNull(), located(k, F.col(f"__pii_{k}.m"), F.col(f"__pii_{k}.g"))), none) for k in KINDS]
    names = F.array(*map(F.lit, KINDS))
    spans = F.transform(
        F.array_sort(F.concat(*parts)),
        lambda s: F.struct(s["start"].alias("start"), s["rank"].alias("rank"), s["end"].alias("end"), s["score"].alias("score"), F.get(names, s["rank"]).alias("kind"), *([s["found"].alias("found")] if keep_found else [])),
    )
    return df.withColumn("pii", spans).drop(*(f"__pii_{k}" for k in KINDS))


def redact(df: DataFrame, text: str = "text") -> DataFrame:
    """``df`` from find_spans with every span's text replaced by its kind in brackets; overlapping spans make one gap.

    The text is cut into blocks once, so that the text between two spans is found without reading it from its start.
    """
    df = without(df, ["__pii_blocks"])
    blocks = F.when(F.size("pii") > 0, F.regexp_extract_all(F.col(text), F.lit(rf"(?s).{{1,{TEXT_BLOCK}}}"), F.lit(0)))
    df = df.withColumn("__pii_blocks", blocks)

    def between(a: Column, b: Column) -> Column:
        def part(k: Column) -> Column:
            first = F.greatest(a - k * TEXT_BLOCK, F.lit(0))
            return F.substring(F.get(F.col("__pii_blocks"), k), first + 1, F.least(b - k * TEXT_BLOCK, F.lit(TEXT_BLOCK)) - first)

        at = F.sequence(F.floor(a / TEXT_BLOCK).cast("int"), F.floor((b - 1) / TEXT_BLOCK).cast("int"))
        return F.when(b > a, F.array_join(F.transform(at, part), "")).otherwise("")

    def piece(s: Column, at: Column) -> Column:
        kind = F.concat(F.lit("["), F.upper(s["kind"]), F.lit("]"))
        return F.when(s.isNull(), between(at, F.length(F.col(text)))).when(s["start"] >= at, F.concat(between(at, s["start"]), kind)).otherwise("")

    # How far the text is used up before each span; one more than there are spans, for what follows the last.
    used = F.concat(F.array(F.lit(0)), running(F.transform("pii", lambda s: s["end"]), F.greatest))
    done = F.array_join(F.zip_with("pii", used, piece), "")
    return df.withColumn(text, F.when(F.size("pii") > 0, done).otherwise(F.col(text))).drop("__pii_blocks")


def listed(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def op7_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The contract's columns, and the spans' scores in their order."""
    found = find_spans(table(spark, sf_dir, "documents").select(F.col("doc_id").cast("long").alias("doc_id"), "text"))
    base = F.filter("pii", lambda s: s["kind"].isin(*BASE))

    def count(kind: str) -> Column:
        return F.size(F.filter("pii", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")

    scores = F.array_join(F.transform("pii", lambda s: F.format_number(s["score"], 1)), ",")
    return found.select("doc_id", *map(count, BASE), F.sha2(listed(base).cast("binary"), 256).alias("base_sha256"), listed(F.col("pii")).alias("spans"), scores.alias("scores"))
