"""Cutting lineage through tables in the shared folder, and reading tables."""

from __future__ import annotations

import contextlib
import tempfile
import uuid
from collections.abc import Callable, Iterator

from pyspark.sql import Column, DataFrame, SparkSession, functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def stage_root(spark: SparkSession) -> str:
    """The folder named in spark.checkpoint.dir; our own only where that is unset."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("bridgerec.stage.dir", None)
    if not root:
        local = spark.sparkContext.master.startswith("local")
        root = "file://" + tempfile.mkdtemp(prefix="bridgerec-stages-") if local else spark.conf.get("spark.sql.warehouse.dir") + "/_stages"
        spark.conf.set("bridgerec.stage.dir", root)
    return root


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
    """Write and read back: what follows is planned on real sizes and survives lost executors. Its shuffle files go."""
    return in_slices(lambda pick: df, name, 1)


#: Tells which rows a slice has, by a column that a step keeps apart: a key of its groups or windows.
Pick = Callable[[str], Column]


def in_slices(make: Callable[[Pick], DataFrame], name: str, n: int) -> DataFrame:
    """One table, written in ``n`` slices one after another: only one slice's shuffle files are there at a time."""
    path = ""
    for s in range(n):
        df = make((lambda c: F.lit(True)) if n == 1 else (lambda c, s=s: F.pmod(F.xxhash64(c), F.lit(n)) == s))
        path = path or f"{stage_root(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
        with tidy(df.sparkSession):
            df.write.mode("append").option("compression", "zstd").parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._stage_path = path
    return out


def release(*frames: DataFrame) -> None:
    """Empty the folders of materialised frames that no later step reads."""
    for df in frames:
        path = getattr(df, "_stage_path", None)
        if path:
            df.sparkSession.range(0, 0, 1, 1).write.mode("overwrite").parquet(path)
