"""Token-id files: independent zstandard frames with a trailing seek table.

A file holds one frame per document (ids as little-endian unsigned 32-bit
integers), then a skippable frame with the documents' ids, then a skippable
frame with the seek table: per frame its compressed size, its plain size and
the low 32 bits of the XXH64 of its plain bytes; the last nine bytes give the
count of frames, a descriptor and a magic number. That is the public seekable
layout, so any zstandard reader can also decompress a file from start to end.

Spark's own text writer puts files into whatever store the path names: a row
is a file's bytes but for the magic number, which is the line separator.

Defined results: null text is an empty document; repeated doc_ids keep their
rows, in input order of equal ids; null doc_ids come first; no rows, no files.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from .common import bounded_batches, drained, materialise, stage_path, table, tidy
from .tokens import json_encoder

#: Fixed values of the public formats.
SKIPPABLE_INDEX, SKIPPABLE_SEEK, SEEK_MAGIC = 0x184D2A51, 0x184D2A5E, 0x8F92EAB1
HAS_CHECKSUM = 0x80
END_ID = 2
FILE_BYTES = 8 << 20
#: Text bytes whose documents one task sorts and writes, and the most such stretches of ids. (A longer one spills, and makes more files.)
STRETCH_BYTES, MOST_STRETCHES = 64 << 20, 100_000


def seek_tail(index: bytes, sizes: list[tuple[int, int, int]]) -> bytes:
    """The two skippable frames, without the final magic number."""
    entries = [*sizes, (len(index) + 8, 0, 0)]
    body = b"".join(struct.pack("<III", *e) for e in entries) + struct.pack("<IB", len(entries), HAS_CHECKSUM)
    return struct.pack("<II", SKIPPABLE_INDEX, len(index)) + index + struct.pack("<II", SKIPPABLE_SEEK, len(body) + 4) + body


def doc_index(ids: list[int | None]) -> bytes:
    return b"".join(struct.pack("<Bq", i is not None, i or 0) for i in ids)


class FrameFile:
    """Random access to a file's bytes; ``read(at, n)`` fetches a range of them."""

    def __init__(self, size: int, read):
        self._read = read
        count, flags, magic = struct.unpack("<IBI", read(size - 9, 9))
        if magic != SEEK_MAGIC or not flags & HAS_CHECKSUM:
            raise ValueError("not a seekable file with checksums")
        table_at = size - 9 - 12 * count
        entries = np.frombuffer(read(table_at, 12 * count), "<u4").reshape(count, 3)
        self._starts = np.append(0, np.cumsum(entries[:, 0].astype(np.int64)))
        self._entries = entries[:-1]
        raw = read(int(self._starts[count - 1]) + 8, int(entries[-1, 0]) - 8)
        self.doc_ids = [i if known else None for known, i in struct.iter_unpack("<Bq", raw)]
        self._d = zstandard.ZstdDecompressor()

    def __len__(self) -> int:
        return len(self._entries)

    def frame(self, k: int) -> bytes:
        """The k-th document's bytes, checked against the table."""
        packed, plain, check = (int(x) for x in self._entries[k])
        data = self._d.decompress(self._read(int(self._starts[k]), packed), max_output_size=max(plain, 1)) if plain else b""
        if len(data) != plain or xxhash.xxh64_intdigest(data) & 0xFFFFFFFF != check:
            raise ValueError(f"frame {k} is damaged")
        return data

    @classmethod
    def of(cls, data: bytes) -> FrameFile:
        return cls(len(data), lambda at, n: data[at : at + n])


def encode_frames(df: DataFrame, cuts: list[int], text: str = "text", tokenizer: str = "byte_bpe_50k.json", end_id: int = END_ID, level: int = 1) -> DataFrame:
    """(doc_id, row_id, stretch, plain, checksum, frame) per document; stretch counts the cuts up to its id."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = json_encoder(tokenizer)
        press = zstandard.ZstdCompressor(level=level, write_content_size=True)
        at = np.array(cuts, np.int64)
        for b in drained(batches):
            for lo, hi, every, bounds in enc.ids(b.column(2)):
                plain, check, frames = [], [], []
                for r in range(hi - lo):
                    raw = np.append(every[bounds[r] : bounds[r + 1]], np.uint32(end_id)).astype("<u4", copy=False).tobytes()
                    plain.append(len(raw))
                    check.append(xxhash.xxh64_intdigest(raw) & 0xFFFFFFFF)
                    frames.append(press.compress(raw))
                ids = b.column(0).slice(lo, hi - lo)
                known = ids.is_valid().to_numpy(zero_copy_only=False)
                stretch = np.where(known, np.searchsorted(at, ids.fill_null(0).to_numpy(), "right"), 0).astype(np.int32)
                yield pa.RecordBatch.from_arrays([ids, b.column(1).slice(lo, hi - lo), pa.array(stretch), pa.array(plain, pa.int64()), pa.array(check, pa.int64()), pa.array(frames, pa.binary())], ["doc_id", "row_id", "stretch", "plain", "checksum", "frame"])

    rows = bounded_batches(df).select(F.col("doc_id").cast("long").alias("doc_id"), F.monotonically_increasing_id().alias("row_id"), F.col(text))
    return rows.mapInArrow(run, "doc_id long, row_id long, stretch int, plain long, checksum long, frame binary")


def stretches(df: DataFrame, text: str = "text", parts: int | None = None) -> list[int]:
    """Ids that cut the documents into stretches of about equal counts, as many as the bytes of all texts ask for.

    A pass over ids and lengths of texts, which shuffles two numbers a task, and one over ids.
    """
    if parts is None:
        total = df.agg(F.sum(F.octet_length(text).cast("long")).alias("b")).first()["b"] or 0
        parts = min(MOST_STRETCHES, -(-total // STRETCH_BYTES))
    if parts < 2:
        return []
    at = F.percentile_approx("doc_id", F.array(*(F.lit(i / parts) for i in range(1, parts))), F.lit(min(1_000_000, 10 * parts)))
    got = df.select(F.col("doc_id").cast("long").alias("doc_id")).agg(at.alias("at")).first()["at"]
    return sorted(set(got or []))


def write_files(df: DataFrame, path: str, parts: int | None = None, file_bytes: int = FILE_BYTES) -> None:
    """Files of about ``file_bytes``; a file lies within one stretch of ids, and in it documents ascend by doc_id.

    Texts are encoded once, where they are read; compressed frames are what moves, every stretch
    to a task of its own. ``parts``: stretches, if not as many as the texts' bytes ask for.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        body, ids, sizes, held, now = [], [], [], 0, None

        def done() -> pa.RecordBatch:
            whole = b"".join(body) + seek_tail(doc_index(ids), sizes)
            return pa.RecordBatch.from_arrays([pa.array([whole], pa.binary())], ["file"])

        for b in drained(batches):
            for doc, stretch, plain, check, frame in zip(*(b.column(k).to_pylist() for k in (0, 2, 3, 4, 5)), strict=True):
                if ids and (held >= file_bytes or stretch != now):
                    yield done()
                    body, ids, sizes, held = [], [], [], 0
                now = stretch
                body.append(frame)
                ids.append(doc)
                sizes.append((len(frame), plain, check))
                held += len(frame) + 21
        if ids:
            yield done()

    cuts = stretches(df, parts=parts)
    frames = encode_frames(df, cuts)
    in_order = frames.repartitionById(len(cuts) + 1, F.col("stretch")).sortWithinPartitions("stretch", "doc_id", "row_id")
    # ISO-8859-1 keeps the separator's bytes as they are; maxRecordsPerFile makes each row a file.
    magic = struct.pack("<I", SEEK_MAGIC).decode("latin-1")
    files = in_order.mapInArrow(run, "file binary").select(F.col("file").cast("string").alias("value"))
    with tidy(df.sparkSession):
        files.write.options(maxRecordsPerFile=1, lineSep=magic, encoding="ISO-8859-1").text(path)


def read_files(spark: SparkSession, path: str) -> DataFrame:
    """Per document of every file: doc_id, start, n_tokens, ids_crc32, in the order of the files' first ids."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in drained(batches):
            for name, data in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                if not data.as_buffer().size:
                    continue
                f = FrameFile.of(data.as_buffer())
                n, crc = [], []
                for k in range(len(f)):
                    raw = f.frame(k)
                    n.append(len(raw) // 4)
                    crc.append(zlib.crc32(raw))
                before = np.append(0, np.cumsum(np.array(n, np.int64))[:-1])
                cols = [pa.array([name] * len(n), pa.string()), pa.array(f.doc_ids, pa.int64()), pa.array(before), pa.array(n, pa.int64()), pa.array(crc, pa.int64())]
                yield pa.RecordBatch.from_arrays(cols, ["file", "doc_id", "before", "n_tokens", "ids_crc32"])

    files = spark.read.format("binaryFile").load(path).select("path", "content")
    docs = materialise(files.mapInArrow(run, "file string, doc_id long, before long, n_tokens long, ids_crc32 long"), "token-docs")
    # The manifest has a row per file. Files of one task follow its count; tasks, at most MOST_STRETCHES, follow their first ids.
    name = F.element_at(F.split("file", "/"), -1)
    manifest = docs.groupBy("file").agg(F.sum("n_tokens").alias("total"), F.min(F.coalesce("doc_id", F.lit(-(1 << 63)))).alias("first")).withColumns({"part": F.regexp_extract(name, r"part-(\d+)", 1).cast("long"), "seq": F.regexp_extract(name, r"-c(\d+)", 1).cast("long")})
    per_part = manifest.groupBy("part").agg(F.sum("total").alias("total"), F.min("first").alias("first"))
    before = Window.orderBy("first", "part").rowsBetween(Window.unboundedPreceding, -1)
    bases = per_part.select("part", F.coalesce(F.sum("total").over(before), F.lit(0)).alias("part_base"))
    within = Window.partitionBy("part").orderBy("seq", "file").rowsBetween(Window.unboundedPreceding, -1)
    manifest = manifest.withColumn("file_base", F.coalesce(F.sum("total").over(within), F.lit(0))).join(bases, "part").select("file", (F.col("part_base") + F.col("file_base")).alias("base"))
    return docs.join(manifest, "file").select("doc_id", (F.col("base") + F.col("before")).alias("start"), "n_tokens", "ids_crc32")


def read_documents(spark: SparkSession, path: str, wanted: list[int]) -> DataFrame:
    """(doc_id, ids) of the wanted documents; only their frames are decompressed."""
    want = frozenset(wanted)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in drained(batches):
            for data in b.column(0):
                f = FrameFile.of(data.as_buffer())
                hit = [k for k, d in enumerate(f.doc_ids) if d in want]
                ids = [np.frombuffer(f.frame(k), "<u4").astype(np.int64) for k in hit]
                yield pa.RecordBatch.from_arrays([pa.array([f.doc_ids[k] for k in hit], pa.int64()), pa.array(ids, pa.list_(pa.int64()))], ["doc_id", "ids"])

    return spark.read.format("binaryFile").load(path).select("content").mapInArrow(run, "doc_id long, ids array<long>")


def op2_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = stage_path(spark, "token-files")
    write_files(table(spark, sf_dir, "documents"), path)
    return read_files(spark, path)
