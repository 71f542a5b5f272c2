"""Byte-level BPE of whole texts in overlapping chunks, and decoding.

A text is exploded into chunks; behind each stand some characters of the next.
Chunks are dealt to tasks, and each is pre-tokenised where it lies, from its own
first character. Two neighbours are stitched inside their overlap, at the first
place where a pre-token surely starts whatever stands around, so that both start
one there: the left chunk's pre-tokens hold up to it, the right chunk's from it
on. (The pattern is matched from left to right and looks ahead over white space
only, so from a shared start on both agree.) Both see the overlap's text and
find the place by themselves; no boundaries need to be sent. Every chunk's
pre-tokens are then encoded by ranks, each distinct one once, and a text's ids
are its chunks' one after another. If an overlap has no such place, the chunks
on both sides are read as one when the text's ids are put together.
Decoding concatenates the raw bytes of the ids.

A text of one chunk takes the same steps, and none of the exchanges.

Defined results: null text is empty, has no ids and decodes to no bytes; rows
stay as they are, whatever repeats; an empty table gives no rows.
"""

from __future__ import annotations

import functools
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession, functions as F

from .common import bounded_batches, drained, extended, slices, table, text_view, without
from .tokens import rank_encoder, rank_encoding

RANKS = "byte_bpe_multi_50k.tiktoken"
#: Characters of a chunk without its overlap, and of the overlap.
CHUNK, OVERLAP = 16_384, 256


@functools.lru_cache(maxsize=1)
def _pattern() -> regex.Pattern:
    from bridgerec import _tokenizer_assets

    return regex.compile(_tokenizer_assets.PATTERN)


#: Whatever stands around, a pre-token starts at a space behind a solid character and at a mark behind a letter.
SURE = re.compile(r"\S |[A-Za-z\u0430-\u044f\u3041-\u3096\u30a1-\u30fa\u4e00-\u9fa5\uac00-\ud7a3][.,;:!?\u3001\u3002\uff0c]")


def starts_of(text: str) -> np.ndarray:
    """Where the pre-tokens of ``text`` start. They cover it without gaps."""
    n = np.fromiter(map(len, _pattern().findall(text)), np.int64)
    return np.append(0, np.cumsum(n))[:-1]


def meeting(overlap: str) -> int | None:
    """Where in an overlap the chunks on both sides start a pre-token; both see the same text, so both find the same place."""
    m = SURE.search(overlap)
    return m.start() + 1 if m else None


def owned(text: str, first: bool, last: bool, size: int, overlap: int) -> tuple[int | None, int | None]:
    """From where to where a chunk's pre-tokens hold: from the place it shares with the chunk before to the one shared with the next."""
    left = 0 if first else meeting(text[:overlap])
    if last:
        return left, len(text)
    right = meeting(text[size:])
    return left, None if right is None else size + right


def byte_starts(text: str, at: np.ndarray) -> tuple[bytes, np.ndarray]:
    """The text's bytes, and where its characters ``at`` begin in them."""
    raw = text.encode()
    if len(raw) == len(text):
        return raw, at
    return raw, np.flatnonzero((np.frombuffer(raw, np.uint8) & 0xC0) != 0x80)[at]


def encode_ranges(parts: list[tuple[str, int, int]], ranks: str) -> list[np.ndarray]:
    """Ids of each text from one place to another: its pre-tokens there, each distinct one encoded once."""
    raw, starts, bound, at, many = [], [], [0], 0, 0
    for text, a, b in parts:
        s = starts_of(text)
        s = s[np.searchsorted(s, a) : np.searchsorted(s, b)]
        if b > a and (not len(s) or s[0] != a):
            raise ValueError("chunks do not meet where a pre-token starts")
        data, s = byte_starts(text[a:b], s - a)
        raw.append(data)
        starts.append(s + at)
        at, many = at + len(data), many + len(s)
        bound.append(many)
    whole = np.frombuffer(b"".join(raw), np.uint8)
    ids, ends = rank_encoder(ranks).pieces(whole, np.append(np.concatenate([*starts, np.zeros(0, np.int64)]), at).astype(np.int64))
    cut = ends[np.array(bound)]
    return [ids[x:y].astype("<u4", copy=False) for x, y in zip(cut[:-1], cut[1:], strict=True)]


def assembled(rows: list[tuple[bytes | None, str | None]], size: int, overlap: int, ranks: str) -> np.ndarray:
    """A text's ids from its chunks in order: ids, or the chunk itself where it does not meet a neighbour.

    Chunks that do not meet are read as one, from the place where the first of them begins to where the last one ends.
    """
    out: list[np.ndarray] = []
    run: list[str] = []
    begin = 0
    for k, (ids, chunk) in enumerate(rows):
        if chunk is None:
            out.append(np.frombuffer(ids, "<u4"))
            continue
        left, right = owned(chunk, k == 0, k == len(rows) - 1, size, overlap)
        if not run:
            begin = left
        if right is None:
            run.append(chunk[:size])
        else:
            text = "".join(run)
            out += encode_ranges([(text + chunk, begin, len(text) + right)], ranks)
            run = []
    return np.concatenate([*out, np.zeros(0, "<u4")]).astype("<u4", copy=False)


def raw_bytes(ids: np.ndarray, ranks: str) -> bytes:
    flat, begin, size = _token_bytes(ranks)
    n = size[ids]
    ends = np.cumsum(n)
    return flat[np.repeat((begin[ids] - (ends - n)).astype(np.int32), n) + np.arange(ends[-1] if len(ends) else 0, dtype=np.int32)].tobytes()


@functools.lru_cache(maxsize=2)
def _token_bytes(ranks: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    _, words = rank_encoding(ranks)
    size = np.array([len(w) for w in words], np.int64)
    return np.frombuffer(b"".join(words), np.uint8), np.cumsum(size) - size, size


def chunked(rows: DataFrame, size: int, overlap: int) -> DataFrame:
    """(doc_id, row_id, k, n, chunk): a row for each chunk of each text; a chunk has ``overlap`` characters of the next behind it."""
    blocks = F.when(F.length("text") <= size, F.array("text")).otherwise(F.regexp_extract_all("text", F.lit(rf"(?s).{{1,{size}}}"), F.lit(0)))
    cut = rows.withColumn("blocks", blocks)
    with_next = F.zip_with("blocks", F.slice("blocks", F.lit(2), F.size("blocks")), lambda x, y: F.concat(x, F.coalesce(F.left(y, F.lit(overlap)), F.lit(""))))
    return cut.select("doc_id", "row_id", F.size("blocks").alias("n"), F.posexplode(with_next).alias("k", "chunk")).select("doc_id", "row_id", "k", "n", "chunk")


def encode(df: DataFrame, text: str = "text", ranks: str = RANKS, chunk: int = CHUNK, overlap: int = OVERLAP, decoded: bool = False) -> DataFrame:
    """(doc_id, ids, n_chunks): ids as bytes of little-endian unsigned 32-bit integers.

    With ``decoded`` the ids are decoded in the same pass into a column of that name.
    All texts go the same way; chunks of a text that has several are dealt to tasks first and
    their ids are put together after.
    """
    rows = bounded_batches(df).select(F.col("doc_id").cast("long").alias("doc_id"), F.monotonically_increasing_id().alias("row_id"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    kind = "doc_id long, ids binary, n_chunks int" + ", decoded binary" * decoded

    def finished(docs: pa.Array, ids: list[np.ndarray], n: list[int]) -> pa.RecordBatch:
        cols = [docs, pa.array([x.tobytes() for x in ids], pa.binary()), pa.array(n, pa.int32())]
        if decoded:
            cols.append(pa.array([raw_bytes(x, ranks) for x in ids], pa.binary()))
        return pa.RecordBatch.from_arrays(cols, ["doc_id", "ids", "n_chunks", "decoded"][: len(cols)])

    def coded(b: pa.RecordBatch) -> Iterator[tuple[int, int, list[np.ndarray | None], list[str]]]:
        """Runs of a batch's rows [lo, hi): their ids, None where a chunk does not meet a neighbour, and their chunks."""
        first, last = b.column(2).to_numpy() == 0, b.column(2).to_numpy() == b.column(3).to_numpy() - 1
        for lo, hi in slices(text_view(b.column(4))[1]):
            chunks = b.column(4).slice(lo, hi - lo).to_pylist()
            ends = [owned(t, first[lo + r], last[lo + r], chunk, overlap) for r, t in enumerate(chunks)]
            meet = [r for r, e in enumerate(ends) if None not in e]
            ids: list[np.ndarray | None] = [None] * len(chunks)
            for r, x in zip(meet, encode_ranges([(chunks[r], *ends[r]) for r in meet], ranks), strict=True):
                ids[r] = x
            yield lo, hi, ids, chunks

    def alone(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in drained(batches):
            for lo, hi, ids, _ in coded(b):
                yield finished(b.column(0).slice(lo, hi - lo), ids, [1] * (hi - lo))

    def parts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in drained(batches):
            for lo, hi, ids, chunks in coded(b):
                cols = [pa.array([None if x is None else x.tobytes() for x in ids], pa.binary()), pa.array([t if x is None else None for x, t in zip(ids, chunks, strict=True)], pa.string())]
                yield pa.RecordBatch.from_arrays([*(b.column(c).slice(lo, hi - lo) for c in range(3)), *cols], ["doc_id", "row_id", "k", "ids", "chunk"])

    def join(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in drained(batches):
            for r in range(len(b)):
                rows = sorted(b.column(1)[r].as_py(), key=lambda x: x["k"])
                yield finished(b.column(0).slice(r, 1), [assembled([(x["ids"], x["chunk"]) for x in rows], chunk, overlap, ranks)], [len(rows)])

    one = chunked(rows.where(F.length("text") <= chunk), chunk, overlap).mapInArrow(alone, kind)
    many = chunked(rows.where(F.length("text") > chunk), chunk, overlap).repartition("row_id", "k")
    done = many.mapInArrow(parts, "doc_id long, row_id long, k int, ids binary, chunk string")
    whole = done.groupBy("row_id").agg(F.first("doc_id").alias("doc_id"), F.collect_list(F.struct("k", "ids", "chunk")).alias("m")).select("doc_id", "m")
    return one.unionByName(whole.mapInArrow(join, kind))


def decode(df: DataFrame, ids: str = "ids", ranks: str = RANKS) -> DataFrame:
    """``df`` plus ``decoded``: the bytes that the ids stand for; none for null."""
    df = without(df, ["decoded"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in drained(batches):
            out = [raw_bytes(np.frombuffer(x.as_buffer() if x.is_valid else b"", "<u4"), ranks) for x in b.column(b.schema.get_field_index(ids))]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(out, pa.binary())], [*b.schema.names, "decoded"])

    return df.mapInArrow(run, extended(df, "decoded binary"))


def op4_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = encode(table(spark, sf_dir, "documents"), decoded=True)
    return out.select("doc_id", F.floor(F.octet_length("ids") / 4).cast("long").alias("n_tokens"), F.sha2("ids", 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"), "n_chunks")
