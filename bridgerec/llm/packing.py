"""Best-fit packing of token pieces with certified bin counts.

Only texts longer than a sequence are cut. Pieces shorter than a sequence are
dealt to partitions by a salted hash; each partition runs best-fit decreasing
over its lengths and certifies the bin count with dual-feasible-function lower
bounds. A partition whose count exceeds its bound hands over the contents of
its open bins; these are dealt anew over fewer partitions and packed again,
until all partitions are certified, one partition is left, or a round closed
hardly any piece (then what is open stays as it is packed). ``certificate``
holds the sequences against the bound over all pieces; ``pack`` logs, round by
round, what each round left open.

Defined results: null text counts as empty and still has its end token; equal
documents are packed one by one; an empty table gives no rows. Packing needs
no text: rows are (doc_id, piece, length).
"""

from __future__ import annotations

import itertools
import logging
import zlib
from bisect import bisect_left, insort
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from .common import bounded_batches, drained, materialise, table
from .tokens import json_encoder

log = logging.getLogger(__name__)

SEQUENCE = 2048
END_ID = 0
#: Pieces that one partition packs.
PER_PARTITION = 20_000
#: A round that leaves more than this share of its pieces open is the last but one.
STUCK = 0.9
PIECES = "doc_id long, row_id long, piece int, start long, length long, ids_crc32 long"


def cut_lengths(n: int, most: int) -> list[int]:
    """Piece lengths of n tokens: all of ``most`` but the first, which has the rest."""
    if n <= most:
        return [n]
    first = n % most
    return ([first] if first else []) + [most] * (n // most)


def encode_pieces(df: DataFrame, text: str = "text", tokenizer: str = "byte_bpe_50k.json", most: int = SEQUENCE, end_id: int = END_ID) -> DataFrame:
    """One row per piece; row_id tells repeated rows of one doc_id apart."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = json_encoder(tokenizer)
        for b in drained(batches):
            ids, rows = b.column(0).to_pylist(), b.column(1).to_pylist()
            out: list[tuple] = []
            for lo, hi, every, bounds in enc.ids(b.column(2)):
                for r in range(lo, hi):
                    toks, at = np.append(every[bounds[r - lo] : bounds[r - lo + 1]], np.uint32(end_id)).astype("<u4", copy=False), 0
                    for k, n in enumerate(cut_lengths(len(toks), most)):
                        out.append((ids[r], rows[r], k, at, n, zlib.crc32(toks[at : at + n])))
                        at += n
            cols = list(zip(*out, strict=True)) or [[]] * 6
            kinds = [pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], ["doc_id", "row_id", "piece", "start", "length", "ids_crc32"])

    return bounded_batches(df).select(F.col("doc_id").cast("long").alias("doc_id"), F.monotonically_increasing_id().alias("row_id"), F.col(text)).mapInArrow(run, PIECES)


def best_fit_decreasing(lengths: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Bin and offset of each item; ties by input order, so the result is deterministic."""
    order = np.argsort(-lengths, kind="stable")
    bins, offs = np.zeros(len(lengths), np.int64), np.zeros(len(lengths), np.int64)
    free: list[tuple[int, int]] = []  # (room, bin), sorted
    made = 0
    for i in order.tolist():
        n = int(lengths[i])
        k = bisect_left(free, (n, -1))
        if k < len(free):
            room, b = free.pop(k)
        else:
            room, b = size, made
            made += 1
        bins[i], offs[i] = b, size - room
        if room > n:
            insort(free, (room - n, b))
    return bins, offs


def lower_bound(lengths: np.ndarray, size: int) -> int:
    """The best of the volume bound and two families of dual feasible functions.

    Family one drops items under a cut-off and rounds items above its
    complement up to a bin; family two rounds sizes to multiples of 1/k.
    Each maps any feasible bin to total at most 1, so sums bound the count.
    """
    return bound_of(np.bincount(lengths, minlength=size + 1).astype(np.int64), size) if len(lengths) else 0


def bound_of(hist: np.ndarray, size: int) -> int:
    """``lower_bound`` from the count of items of each length."""
    x = np.arange(size + 1)
    best = -(-int((hist * x).sum()) // size)
    count, volume = np.append(0, np.cumsum(hist)), np.append(0, np.cumsum(hist * x))
    for cut in range(1, size // 2 + 1):
        big = int(count[size + 1] - count[size - cut + 1])
        mid = int(volume[size - cut + 1] - volume[cut])
        best = max(best, big + -(-mid // size))
    for k in range(1, 101):
        scaled = x * (k + 1)
        value = np.where(scaled % size == 0, x * k, (scaled // size) * size)  # in units of 1 / (k * size)
        best = max(best, -(-int((hist * value).sum()) // (k * size)))
    return best


def certificate(packed: DataFrame, size: int = SEQUENCE) -> tuple[int, int]:
    """Sequences, and the lower bound of any packing of the pieces. A count for each length reaches the driver."""
    hist = np.zeros(size + 1, np.int64)
    for r in packed.groupBy("length").agg(F.count("*").alias("n")).collect():
        hist[r["length"]] = r["n"]
    return packed.select("sequence_id").distinct().count(), bound_of(hist, size)


def pack(pieces: DataFrame, size: int = SEQUENCE, per_partition: int = PER_PARTITION) -> DataFrame:
    """``pieces`` plus sequence_id and offset. ``pieces`` must be materialised: it is read in every round."""
    n = pieces.where(F.col("length") < size).count()
    key = ["row_id", "piece"]
    todo, done = pieces.where(F.col("length") < size).select(*key, "length"), None
    last = False
    for r in itertools.count():
        parts = max(1, -(-n // per_partition))
        last = last or parts == 1

        def group(pdf: pd.DataFrame) -> pd.DataFrame:
            pdf = pdf.sort_values(key, kind="stable", ignore_index=True)
            lengths = pdf["length"].to_numpy(np.int64)
            bins, offs = best_fit_decreasing(lengths, size)
            fill = np.bincount(bins, weights=lengths).astype(np.int64)
            gap = len(fill) > lower_bound(lengths, size)
            # A certified partition keeps its bins; another gives up those that still have room.
            kept = np.ones(len(fill), bool) if last or not gap else fill == size
            return pdf.assign(bin=bins, offset=offs, done=kept[bins])

        dealt = todo.withColumn("part", F.pmod(F.xxhash64(*key, F.lit(r)), F.lit(parts)))
        packed = dealt.groupBy("part").applyInPandas(group, "row_id long, piece int, length long, part long, bin long, offset long, done boolean")
        packed = materialise(packed, f"pack-{r}")
        # (round, part, bin) in one number: 9 bits, 30 bits, 24 bits.
        ready = packed.where("done").select(*key, (F.lit(r).cast("long") * F.lit(1 << 54) + F.col("part") * F.lit(1 << 24) + F.col("bin")).alias("sequence_id"), "offset")
        done = ready if done is None else done.unionByName(ready)
        if last:
            break
        todo = packed.where(~F.col("done")).select(*key, "length")
        left = todo.count()
        log.info("packing round %d: %d pieces in %d partitions, %d of them left open", r, n, parts, left)
        if not left:
            break
        last, n = left > STUCK * n, left
    full = pieces.where(F.col("length") >= size).withColumns({"sequence_id": -1 - F.monotonically_increasing_id(), "offset": F.lit(0).cast("long")})
    return pieces.where(F.col("length") < size).join(done, key).unionByName(full)


def pack_documents(docs: DataFrame, text: str = "text", tokenizer: str = "byte_bpe_50k.json", size: int = SEQUENCE) -> DataFrame:
    pieces = materialise(encode_pieces(docs, text, tokenizer, size), "pieces")
    return pack(pieces, size)


def op5_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    packed = pack_documents(table(spark, sf_dir, "documents"))
    return packed.select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")
