"""Shared helpers: table reading, cutting lineage, connected components, Arrow text views."""

from __future__ import annotations

import contextlib
import ctypes
import os
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F, types as T

#: Text bytes that one vectorised step works on; bounds a Python worker's memory.
SLICE_BYTES = 1 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


#: Rows and bytes of an Arrow batch that goes to a Python worker and back; whole texts are in it.
BATCH_ROWS, BATCH_BYTES = 1000, 4 << 20


def bounded_batches(df: DataFrame) -> DataFrame:
    """Keep Arrow batches small on both sides, by rows and by bytes; a text over the bound is a batch of its own.

    (Runtime options of the session; smaller ones stay.)
    """
    conf = df.sparkSession.conf
    for name, most in (("maxRecordsPerBatch", BATCH_ROWS), ("maxBytesPerBatch", BATCH_BYTES)):
        now = conf.get(f"spark.sql.execution.arrow.{name}")
        if not (now.isdigit() and 0 < int(now) <= most):
            conf.set(f"spark.sql.execution.arrow.{name}", str(most))
    return df


def stage_root(spark: SparkSession) -> str:
    """The folder that driver and executors share for cut lineage.

    A cluster names it in ``spark.checkpoint.dir``. Where that is unset (tests in
    local mode) a folder of our own is made and remembered in the session.
    """
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("bridgerec.stage.dir", None)
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            root = spark.conf.get("spark.sql.warehouse.dir") + "/_stages"
        else:
            root = "file://" + tempfile.mkdtemp(prefix="bridgerec-stages-")
        spark.conf.set("bridgerec.stage.dir", root)
    return root


def stage_path(spark: SparkSession, name: str) -> str:
    return f"{stage_root(spark)}/{name}-{uuid.uuid4().hex}"


@contextlib.contextmanager
def tidy(spark: SparkSession) -> Iterator[None]:
    """Shuffle files of a write go as it ends. (A runtime option of the session, put back after.)"""
    name = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(name, "false")
    spark.conf.set(name, "true")
    try:
        yield
    finally:
        spark.conf.set(name, before)


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: the cut survives lost executors, and its shuffle files go."""
    spark = df.sparkSession
    path = stage_path(spark, name)
    with tidy(spark):
        df.write.option("compression", "zstd").parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._stage_path = path
    return out


def release(*frames: DataFrame) -> None:
    """Empty the folders of materialised frames that no later step reads."""
    for df in frames:
        path = getattr(df, "_stage_path", None)
        if path:
            df.sparkSession.range(0, 0, 1, 1).write.mode("overwrite").parquet(path)


def without(df: DataFrame, names: list[str]) -> DataFrame:
    """Drop input columns whose names the operator is about to add (case-insensitively)."""
    low = {n.lower() for n in names}
    return df.drop(*[c for c in df.columns if c.lower() in low])


def extended(df: DataFrame, fields: str) -> T.StructType:
    return T.StructType(df.schema.fields + T.StructType.fromDDL(fields).fields)


def text_view(arr: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes and offsets (n + 1, int64, from 0) of a string array; null reads as empty."""
    if isinstance(arr, pa.ChunkedArray):
        arr = arr.combine_chunks()
    if arr.null_count:
        arr = arr.fill_null("")
    if not len(arr):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    kind = np.int64 if pa.types.is_large_string(arr.type) or pa.types.is_large_binary(arr.type) else np.int32
    _, off, data = arr.buffers()
    offsets = np.frombuffer(off, kind)[arr.offset : arr.offset + len(arr) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[offsets[0] : offsets[-1]], offsets - offsets[0]


def drained(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The batches; memory freed in between goes back to the system, as Python workers outlive their tasks."""
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # glibc alone has it
    for b in batches:
        yield b
        del b
        pa.default_memory_pool().release_unused()
        if trim:
            trim(0)


def slices(offsets: np.ndarray, most: int = SLICE_BYTES) -> Iterator[tuple[int, int]]:
    """Runs of rows [lo, hi) of at most ``most`` bytes each; a longer row stands alone."""
    lo, n = 0, len(offsets) - 1
    while lo < n:
        hi = int(np.searchsorted(offsets, offsets[lo] + most, "right")) - 1
        hi = min(n, max(hi, lo + 1))
        yield lo, hi
        lo = hi


def binary_array(data: np.ndarray, offsets: np.ndarray) -> pa.Array:
    off = np.ascontiguousarray(offsets, np.int64)
    return pa.Array.from_buffers(pa.large_binary(), len(off) - 1, [None, pa.py_buffer(off), pa.py_buffer(np.ascontiguousarray(data))])


#: Keys of more rows than the first are hot, or of so many that there are at most as many hot keys as the second.
HOT_ROWS, HOT_KEYS = 64, 10_000


def attached(rows: DataFrame, found: DataFrame, keys: list[str], total: int) -> DataFrame:
    """``rows`` left-joined with ``found``: the keys, n (how many rows have them) and other columns, which are added. ``total``: rows, about.

    Hot keys are at most HOT_KEYS whatever the rows, so what was found for them is
    broadcast and their rows stay where they are; the others meet it in a join.
    """
    many = max(HOT_ROWS, total // HOT_KEYS)
    more = [c for c in found.columns if c not in (*keys, "n")]
    hot = F.broadcast(found.where(F.col("n") > many).select(*keys, F.struct(*more).alias("hot")))
    marked = rows.join(hot, keys, "left")
    cold = marked.where("hot is null").select(*rows.columns).join(found.where(F.col("n") <= many).select(*keys, *more), keys, "left").select(*rows.columns, *more)
    return cold.unionByName(marked.where("hot is not null").select(*rows.columns, "hot.*"))


def with_least(rows: DataFrame, total: int) -> DataFrame:
    """``rows`` (a, b) plus m, the smallest b of each a."""
    return attached(rows, rows.groupBy("a").agg(F.min("b").alias("m"), F.count("*").alias("n")), ["a"], total)


#: Links that one step of ``contracted`` holds.
CONTRACT_LINKS = 1 << 20


def stars(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Links (smallest id, other id) of each component of the links a, b."""
    ids, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    u, v = at[: len(a)], at[len(a) :]
    low = np.arange(len(ids))
    while (apart := low[u] != low[v]).any():
        x, y = low[u[apart]], low[v[apart]]
        np.minimum.at(low, np.maximum(x, y), np.minimum(x, y))
        while ((nxt := low[low]) != low).any():
            low = nxt
    other = np.flatnonzero(low != np.arange(len(ids)))
    return ids[low[other]], ids[other]


def contracted(links: DataFrame) -> DataFrame:
    """Links (a < b) with the components of ``links``, and no more of them: each task makes its own links to stars, some at a time."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, np.ndarray]] = []
        size = 0

        def flush() -> pa.RecordBatch:
            a, b = stars(*(np.concatenate(x) for x in zip(*held, strict=True)))
            return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])

        for x in drained(batches):
            held.append((x.column(0).to_numpy(), x.column(1).to_numpy()))
            size += x.num_rows
            if size >= CONTRACT_LINKS:
                yield flush()
                held, size = [], 0
        if held:
            yield flush()

    rows = links.where("a <> b").select(F.col("a").cast("long").alias("a"), F.col("b").cast("long").alias("b"))
    return rows.mapInArrow(run, "a long, b long")


def state(cur: DataFrame) -> tuple:
    return tuple(cur.agg(F.count("*").alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("h")).first())


def connected_components(links: DataFrame, rounds: int = 60) -> DataFrame:
    """(id, component_id): the smallest id reachable over undirected links (columns a, b).

    Tasks first make the links that they have to stars, before and after an exchange. Then large-star and small-star steps
    alternate, whose rows stay at most the links' count, until one changes nothing; every step is
    written to the shared folder. Each round costs the driver several plans, so few rounds matter.
    """
    cur = materialise(contracted(contracted(links).distinct()), "cc")
    last = state(cur)
    total = last[0]
    for _ in range(rounds if total else 0):
        # Large star: every larger neighbour of a node points at the smallest of the node and its neighbours.
        both = cur.select("a", "b").union(cur.select(F.col("b"), F.col("a")))
        large = with_least(both, 2 * total).where("b > a").select(F.col("b").alias("a"), F.least("a", "m").alias("b")).distinct()
        down = materialise(large, "cc")
        # Small star: smaller neighbours and the node itself point at the smallest.
        seen = with_least(down, total)
        small = seen.select(F.col("m").alias("a"), F.col("b")).where("a <> b").union(seen.select(F.col("m").alias("a"), F.col("a").alias("b")))
        nxt = materialise(small.distinct(), "cc")
        now = state(nxt)
        release(cur, down)
        cur = nxt
        if now == last:
            break
        last = now
    else:
        if total:
            raise RuntimeError("connected components did not settle")
    # Now every link points from a component's smallest id.
    return cur.select(F.col("b").alias("id"), F.col("a").alias("component_id")).union(cur.select("a", "a").distinct())


os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
