"""Quality rules: hashed n-gram log-likelihood ratio of trusted target against raw corpus.

Two multinomials over hashed n-grams are counted over all documents: the raw
corpus, and all documents labelled good and not toxic. The
n-grams are those of the words (1 to 2 small-letter words), and of word shapes
(1 to 3; a shape keeps case, digits and signs of a word, not its letters).

A document's score is the mean log ratio of its shapes plus that of its words,
in integer units so that sums do not depend on order. A word n-gram counts only
where the target has support for it, and against what the target's own words
have on average; without support its ratio is 0. So words tell texts apart where
labels cover their language, and elsewhere shapes alone decide: the ratio must
not reject a language because no label covers it. The threshold is a low
percentile of the trusted documents' own scores, less a slack; every document is
compared with it.

Defined results: null or wordless text has zero words and fails the base rule;
a document without labels in the table just isn't a target; with no target at
all every ratio is 0 and only the base rule decides; null labels count as no
label; a document with several label rows is trusted if one calls it good and
none toxic; repeated rows each get a row; input columns named like outputs are
replaced.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession, functions as F

from .common import bounded_batches, drained, extended, materialise, release, slices, table, text_view, tidy, without
from .words import coded, hashes, lower_ascii, mix, word_bounds

#: Buckets of hashed shape n-grams, behind them those of word n-grams, and segments in which counts travel. The model's size is fixed by these.
SHAPE_BUCKETS, WORD_BUCKETS, SEGMENTS = 1 << 16, 1 << 18, 20
BUCKETS = SHAPE_BUCKETS + WORD_BUCKETS
#: Longest n-grams of shapes and of words, and counts in the target from which a word n-gram has support.
SHAPE_GRAM, WORD_GRAM, SUPPORT = 3, 2, 3
#: N-grams' worth of raw corpus in the target's distribution, and the bound of a log ratio.
PRIOR, MOST_RATIO = 1000.0, 2.0
#: Percentile of trusted scores that sets the threshold, and what is allowed below it.
LOW_SHARE, SLACK = 0.001, 0.4
UNIT = 1 << 16
COLUMNS = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, score long, base_failed boolean"
_SYMBOL = np.zeros(256, bool)
_SYMBOL[list(b"#*$%&|<>")] = True
_CLASS = np.arange(256).astype(np.uint8)
_CLASS[97:123], _CLASS[128:], _CLASS[65:91], _CLASS[48:58] = 97, 97, 65, 48
_WORD_START_BYTE = (np.arange(256) & 0xC0) != 0x80


def per_text(hit: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    total = np.append(0, np.cumsum(hit, dtype=np.int64))
    return np.diff(total[offsets])


def shapes(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Texts with letters as ``a``, ASCII capitals as ``A``, digits as ``0``, and runs of one character as one."""
    x = _CLASS[data]
    fresh = np.zeros(len(x) + 1, bool)
    fresh[offsets] = True
    keep = np.append(True, x[1:] != x[:-1])[: len(x)] | fresh[:-1]
    return x[keep], np.append(0, np.cumsum(keep))[offsets]


def hashed(data: np.ndarray, offsets: np.ndarray, longest: int, buckets: int) -> tuple[np.ndarray, np.ndarray]:
    """Bucket and text of every n-gram of words, up to the longest."""
    starts, ends = word_bounds(data, offsets)
    codes, values = coded(data, starts, ends)
    owner = np.searchsorted(offsets, starts, "right") - 1
    one = hashes(values)[codes] if len(codes) else np.zeros(0, np.uint64)
    h, found, owners = one, [one], [owner]
    for n in range(1, longest):
        h = mix(h[: max(0, len(codes) - n)], one[n:])
        same = owner[: len(h)] == owner[n : n + len(h)]
        found.append(h[same])
        owners.append(owner[: len(h)][same])
    shift = np.uint64(64 - (buckets.bit_length() - 1))
    return (np.concatenate(found) >> shift).astype(np.int64), np.concatenate(owners)


def grams(data: np.ndarray, offsets: np.ndarray) -> list[tuple[np.ndarray, np.ndarray]]:
    """Bucket and text of every n-gram: of shapes, and of words."""
    words, owner = hashed(lower_ascii(data), offsets, WORD_GRAM, WORD_BUCKETS)
    return [hashed(*shapes(data, offsets), SHAPE_GRAM, SHAPE_BUCKETS), (words + SHAPE_BUCKETS, owner)]


def repeated_words(codes: np.ndarray, owner: np.ndarray, n: int, width: int = 5) -> np.ndarray:
    """Words of each text in windows of ``width`` words that it holds twice or more."""
    m = len(codes) - width + 1
    if m < 2:
        return np.zeros(n, np.int64)
    x = codes.astype(np.uint64) + np.uint64(1)
    h = owner[:m].astype(np.uint64)
    for k in range(width):
        h = mix(h, x[k : k + m])
    whole = owner[:m] == owner[width - 1 :]
    h, at = h[whole], np.flatnonzero(whole)
    order = np.argsort(h, kind="stable")
    same = h[order][1:] == h[order][:-1]
    twice = np.append(same, False) | np.append(False, same)
    edge = np.zeros(len(codes) + 1, np.int64)
    begin = at[order[twice]]
    np.add.at(edge, begin, 1)
    np.add.at(edge, begin + width, -1)
    return np.bincount(owner[np.cumsum(edge[:-1]) > 0], minlength=n).astype(np.int64)


def repeated_lines(data: np.ndarray, offsets: np.ndarray, word_starts: np.ndarray) -> np.ndarray:
    if not len(data):
        return np.zeros(len(offsets) - 1, np.int64)
    brk = np.flatnonzero(data == 10)
    starts = np.sort(np.concatenate([offsets[:-1], brk + 1]), kind="stable")
    ends = np.sort(np.concatenate([offsets[1:], brk]), kind="stable")
    filled = np.searchsorted(word_starts, ends) > np.searchsorted(word_starts, starts)
    starts, ends = starts[filled], ends[filled]
    n = len(offsets) - 1
    if not len(starts):
        return np.zeros(n, np.int64)
    codes, values = coded(data, starts, ends)
    owner = np.searchsorted(offsets, starts, "right") - 1
    first = np.unique(owner * len(values) + codes)
    return np.bincount(owner, minlength=n) - np.bincount(first // len(values), minlength=n)


def corpus_counts(df: DataFrame, text: str, target: str) -> np.ndarray:
    """(2, BUCKETS) n-gram counts: of all rows, and of rows where the boolean ``target`` holds.

    Tasks send one compressed vector a segment, which are summed by segment; what
    reaches the driver is the fixed 2 * BUCKETS numbers.
    """
    each = 2 * BUCKETS // SEGMENTS

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((2, BUCKETS), np.int64)
        for b in drained(batches):
            data, offsets = text_view(b.column(0))
            good = b.column(1).fill_null(False).to_numpy(zero_copy_only=False)
            for lo, hi in slices(offsets):
                off = offsets[lo : hi + 1] - offsets[lo]
                for which, owner in grams(data[offsets[lo] : offsets[hi]], off):
                    total[0] += np.bincount(which, minlength=BUCKETS)
                    mine = which[good[lo:hi][owner]]
                    if len(mine):
                        total[1] += np.bincount(mine, minlength=BUCKETS)
        press = zstandard.ZstdCompressor(level=1)
        parts = [press.compress(p.tobytes()) for p in total.reshape(SEGMENTS, each)]
        yield pa.RecordBatch.from_arrays([pa.array(range(SEGMENTS), pa.int32()), pa.array(parts, pa.binary())], ["segment", "counts"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[int, np.ndarray] = {}
        d = zstandard.ZstdDecompressor()
        for b in drained(batches):
            for k, c in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                total[k] = total.get(k, 0) + np.frombuffer(d.decompress(c), np.int64)
        yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.int32()), pa.array([v.tobytes() for v in total.values()], pa.binary())], ["segment", "counts"])

    kind = "segment int, counts binary"
    rows = bounded_batches(df).select(text, target).mapInArrow(count, kind).repartition(SEGMENTS, "segment").mapInArrow(add, kind).collect()
    out = np.zeros((SEGMENTS, each), np.int64)
    for r in rows:
        out[r["segment"]] = np.frombuffer(r["counts"], np.int64)
    return out.reshape(2, BUCKETS)


def log_ratio(counts: np.ndarray) -> np.ndarray:
    """Integer log ratio of the target and raw multinomials by bucket; 0 without a target."""
    out = np.zeros(BUCKETS)
    for at, words in ((slice(0, SHAPE_BUCKETS), False), (slice(SHAPE_BUCKETS, BUCKETS), True)):
        raw, good = counts[:, at].astype(float)
        if not good.sum():
            continue
        # The target is smoothed towards the raw corpus, and a ratio is bounded, so that a rare n-gram decides nothing.
        base = raw / max(raw.sum(), 1.0)
        p = (good + PRIOR * base) / (good.sum() + PRIOR)
        seen = good >= SUPPORT if words else raw > 0
        ratio = np.log(p[seen] / base[seen])
        if words and seen.any():
            ratio -= (good[seen] * ratio).sum() / good[seen].sum()
        out[at][seen] = np.clip(ratio, -MOST_RATIO, MOST_RATIO)
    return np.rint(out * UNIT).astype(np.int64)


def measure(df: DataFrame, ratio: np.ndarray, text: str = "text", drop_text: bool = False) -> DataFrame:
    """``df`` plus COLUMNS. score is the mean ratio of shape n-grams plus that of word n-grams, in units of 1 / UNIT."""
    names = [c.split()[0] for c in COLUMNS.split(", ")]
    df = without(df, names)
    rest = df.drop(text) if drop_text else df
    keep, schema = rest.columns, extended(rest, COLUMNS)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in drained(batches):
            data, offsets = text_view(b.column(b.schema.get_field_index(text)))
            got: list[list[np.ndarray]] = []
            for lo, hi in slices(offsets):
                off = offsets[lo : hi + 1] - offsets[lo]
                part, n = data[offsets[lo] : offsets[hi]], hi - lo
                starts, ends = word_bounds(part, off)
                owner = np.searchsorted(off, starts, "right") - 1
                codes, values = coded(part, starts, ends)
                words = np.bincount(owner, minlength=n).astype(np.int64)
                solid = _WORD_START_BYTE[part] & ~np.isin(part, [9, 10, 11, 12, 13, 32])
                score = np.zeros(n, np.int64)
                for which, text_of in grams(part, off) if len(codes) else []:
                    # Sums of integers under 2^53 are exact in doubles.
                    score += np.bincount(text_of, weights=ratio[which], minlength=n).astype(np.int64) // np.maximum(np.bincount(text_of, minlength=n), 1)
                again = repeated_words(codes, owner, n)
                got.append([words, per_text(solid, off), per_text(_SYMBOL[part], off), repeated_lines(part, off, starts), again, score, (words < 10) | (100 * again > 20 * words)])
            cols = [np.concatenate(c) for c in zip(*got, strict=True)] if got else [np.zeros(0, np.int64)] * 6 + [np.zeros(0, bool)]
            yield pa.RecordBatch.from_arrays([b.column(b.schema.get_field_index(c)) for c in keep] + [pa.array(c) for c in cols], [*keep, *names])

    return bounded_batches(df).mapInArrow(run, schema)


def trusted_ids(labels: DataFrame) -> DataFrame:
    """Ids of all documents labelled good and not toxic."""
    per = labels.where("doc_id is not null").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max("quality").alias("good"), F.max("toxic").alias("bad"))
    return per.where((F.col("good") == 1) & (F.coalesce("bad", F.lit(0)) == 0)).select("doc_id")


def fit(docs: DataFrame, labels: DataFrame) -> tuple[np.ndarray, int]:
    """Ratios by bucket and the score threshold.

    The ids are written once, so that Spark plans their joins on their size: broadcast while small, else by an exchange of texts.
    """
    rows, good = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), materialise(trusted_ids(labels), "trusted")
    marked = rows.join(good.withColumn("trusted", F.lit(True)), "doc_id", "left").select("text", "trusted")
    with tidy(docs.sparkSession):
        ratio = log_ratio(corpus_counts(marked, "text", "trusted"))
    target = measure(rows.join(good, "doc_id", "left_semi"), ratio, drop_text=True)
    low = target.where("not base_failed").agg(F.percentile("score", F.lit(LOW_SHARE))).first()[0]
    release(good)
    return ratio, int(np.floor((low if low is not None else 0) - SLACK * UNIT))


def rate(df: DataFrame, model: tuple[np.ndarray, int], drop_text: bool = False) -> DataFrame:
    ratio, threshold = model
    out = measure(without(df, ["kept"]), ratio, drop_text=drop_text)
    return out.withColumn("kept", ~F.col("base_failed") & (F.col("score") >= F.lit(threshold)))


def op1_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    model = fit(docs, table(spark, sf_dir, "labels"))
    return rate(docs, model, drop_text=True).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "score")
