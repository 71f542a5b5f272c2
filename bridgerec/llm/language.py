"""Language identification by compression.

Each language has a raw-content zstandard dictionary made of labelled texts. A
text, in small letters and without signs, is encoded with every dictionary, window by window, and the language with
the smallest total is chosen. The score is what the best dictionary saves
against the second best, as a share of the second best's size; a text below
``MARGIN`` is rejected.

The dictionaries are fitted on a bounded sample: of each language the
``PER_LANGUAGE`` labelled texts with the smallest hash of their id, as far as
``DICTIONARY`` folded bytes go. A text longer than ``SAMPLE`` characters gives
``STRETCHES`` stretches that lie evenly over the whole of it, of ``SAMPLE``
characters together. At most the ``LANGUAGES`` languages with the most labelled
texts are learned; others are never predicted. Prediction takes whole texts, and
looks at nothing but the text.

Defined results: null text and text without letters are ``und`` with score 0
and rejected; ties go to the first language by name; without any labelled
text everything is ``und``; repeated rows count once when learning, and each get
a row; input columns named like outputs are replaced.
"""

from __future__ import annotations

import functools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import zstandard
from pyspark.sql import Column, DataFrame, SparkSession, Window, functions as F

from .common import bounded_batches, drained, extended, table, text_view, without

PER_LANGUAGE, DICTIONARY, LANGUAGES = 128, 128 << 10, 200
SAMPLE, STRETCHES = 1024, 4
WINDOW, LEVEL = 4096, 6
MARGIN = 0.01
UNKNOWN = "und"
_FOLD = np.full(256, 32, np.uint8)
_FOLD[97:123] = _FOLD[65:91] = np.arange(97, 123)
_FOLD[128:] = np.arange(128, 256)


def fold(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Texts with small letters (ASCII and Latin-1); other ASCII characters are spaces, runs of them one space."""
    x = _FOLD[data]
    if len(x) > 1:
        x[1:][(data[:-1] == 0xC3) & (data[1:] <= 0x9E) & (data[1:] >= 0x80)] += 32
    fresh = np.zeros(len(x) + 1, bool)
    fresh[offsets] = True
    keep = np.append(True, (x[1:] != 32) | (x[:-1] != 32))[: len(x)] | fresh[:-1]
    return x[keep], np.append(0, np.cumsum(keep))[offsets]


def held_out(doc_id: Column) -> Column:
    return F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2


def stretches(text: Column, sample: int = SAMPLE, many: int = STRETCHES) -> Column:
    """The text, or what lies at even distances in a longer one, from its first character to its last."""
    each = sample // many
    step = (F.length(text) - each) / F.lit(float(many - 1))
    parts = [F.substring(text, F.floor(step * i).cast("int") + 1, F.lit(each)) for i in range(many)]
    return F.when(F.length(text) <= sample, text).otherwise(F.concat_ws(" ", *parts))


def learn(docs: DataFrame, text: str = "text", lang: str = "lang", key: str = "doc_id") -> dict[str, bytes]:
    """A dictionary for each language. Only ids and languages are ranked; the sampled texts are found by id."""
    rows = docs.select(F.col(lang).cast("string").alias("lang"), F.col(key).cast("long").alias("key"), F.col(text).alias("text"))
    rows = rows.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & F.col("key").isNotNull())
    most = rows.groupBy("lang").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "lang").limit(LANGUAGES).select("lang")
    first = Window.partitionBy("lang").orderBy("h", "key")
    ids = rows.select("lang", "key", F.xxhash64("key").alias("h")).withColumn("r", F.row_number().over(first)).where(F.col("r") <= PER_LANGUAGE)
    # At most PER_LANGUAGE * LANGUAGES ids.
    chosen = ids.join(F.broadcast(most), "lang", "left_semi").select("lang", "key", "h").distinct()
    sample = rows.join(F.broadcast(chosen), ["lang", "key"]).select("lang", "h", "key", stretches(F.col("text")).alias("text")).distinct()
    # An id that repeats with many texts takes no more places than others.
    nth = F.row_number().over(Window.partitionBy("lang").orderBy("h", "key", "text"))
    out: dict[str, bytes] = {}
    for r in sample.withColumn("r", nth).where(F.col("r") <= PER_LANGUAGE).orderBy("lang", "r").collect():
        raw = np.frombuffer(r["text"].encode(), np.uint8)
        out[r["lang"]] = out.get(r["lang"], b"") + fold(raw, np.array([0, len(raw)]))[0].tobytes()[: DICTIONARY - len(out.get(r["lang"], b""))]
    return {k: v for k, v in sorted(out.items()) if len(v) >= 8}


@functools.lru_cache(maxsize=2)
def _compressors(model: tuple[tuple[str, bytes], ...], level: int) -> list[zstandard.ZstdCompressor]:
    out = []
    for _, data in model:
        d = zstandard.ZstdCompressionDict(data, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
        d.precompute_compress(level=level)
        out.append(zstandard.ZstdCompressor(level=level, dict_data=d, write_content_size=False, write_checksum=False, write_dict_id=False))
    return out


def sizes(model: tuple[tuple[str, bytes], ...], text: memoryview, window: int = WINDOW, level: int = LEVEL) -> list[int]:
    """Bytes of the text under each dictionary, in windows that each start from the dictionary."""
    parts = [text[i : i + window] for i in range(0, len(text), window)]
    return [sum(len(c.compress(p)) for p in parts) for c in _compressors(model, level)]


def identify(df: DataFrame, model: dict[str, bytes], text: str = "text", margin: float = MARGIN, drop_text: bool = False) -> DataFrame:
    """``df`` plus lang_pred, score and accepted."""
    df = without(df, ["lang_pred", "score", "accepted"])
    rest = df.drop(text) if drop_text else df
    keep, schema = rest.columns, extended(rest, "lang_pred string, score double, accepted boolean")
    pairs = tuple(sorted(model.items()))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = [k for k, _ in pairs]
        for b in drained(batches):
            col = b.column(b.schema.get_field_index(text))
            letters = pc.fill_null(pc.match_substring_regex(col, r"\p{L}"), False).to_numpy(zero_copy_only=False)
            data, off = fold(*text_view(col))
            view = memoryview(np.ascontiguousarray(data))
            lang, score = [UNKNOWN] * len(col), np.zeros(len(col))
            if names:
                for r in np.flatnonzero(letters).tolist():
                    n = sizes(pairs, view[off[r] : off[r + 1]])
                    best = min(range(len(n)), key=n.__getitem__)
                    lang[r] = names[best]
                    second = min((x for k, x in enumerate(n) if k != best), default=0)
                    score[r] = 1 - n[best] / second if second else 1.0
            ok = letters & (score >= margin)
            yield pa.RecordBatch.from_arrays([b.column(b.schema.get_field_index(c)) for c in keep] + [pa.array(lang, pa.string()), pa.array(score), pa.array(ok)], [*keep, "lang_pred", "score", "accepted"])

    return bounded_batches(df).mapInArrow(run, schema)


def op3_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select(F.col("doc_id").cast("long").alias("doc_id"), "text", "lang")
    model = learn(docs.where(~held_out(F.col("doc_id"))))
    rows = docs.select("doc_id", F.coalesce(held_out(F.col("doc_id")), F.lit(False)).alias("held_out"), "text")
    return identify(rows, model, drop_text=True)
