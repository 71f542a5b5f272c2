"""Sharding by a permutation-filled lookup table.

Every shard has its own preference order over the slots of a prime-sized
table; shards take turns to claim the first slot of their order that is free.
Placement is one hash and one lookup. A shard that leaves frees its slots, and
few others move.

The table has a fixed size whatever the data, so it is broadcast. Defined
results: a null key is placed as the empty string; equal keys share a shard.
"""

from __future__ import annotations

import hashlib

from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from .common import table, without

SLOTS, SHARDS = 65_537, 64


def digest(name: str) -> int:
    return int(hashlib.md5(name.encode()).hexdigest()[:12], 16)


def fill(shards: list[str], slots: int = SLOTS) -> list[int]:
    """The shard number of each slot. ``slots`` is a prime, so each step size visits all of them."""
    if not shards or slots < len(shards) or any(slots % d == 0 for d in range(2, int(slots**0.5) + 1)):
        raise ValueError("there must be shards, and a prime number of slots for them")
    step = [digest(f"step|{s}") % (slots - 1) + 1 for s in shards]
    place = [digest(f"first|{s}") % slots for s in shards]
    owner, left = [-1] * slots, slots
    while left:
        for i in range(len(shards)):
            while owner[place[i]] >= 0:
                place[i] = (place[i] + step[i]) % slots
            owner[place[i]] = i
            left -= 1
            if not left:
                break
    return owner


def slot_of(key: Column, slots: int = SLOTS) -> Column:
    text = F.coalesce(key.cast("string"), F.lit(""))
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 12), 16, 10).cast("long") % F.lit(slots)


def lookup(spark: SparkSession, owner: list[int]) -> DataFrame:
    """(slot, shard), made by the JVM from one constant."""
    listed = F.split(F.lit(",".join(map(str, owner))), ",")
    return spark.range(1).select(F.posexplode(listed).alias("slot", "shard")).select(F.col("slot").cast("long").alias("slot"), F.col("shard").cast("int").alias("shard"))


def assign(df: DataFrame, key: str = "doc_id", shards: list[str] | None = None, slots: int = SLOTS) -> DataFrame:
    """``df`` plus slot and shard, without a shuffle."""
    owner = fill(shards or [f"shard-{i}" for i in range(SHARDS)], slots)
    df = without(df, ["slot", "shard"])
    return df.withColumn("slot", slot_of(F.col(key), slots)).join(F.broadcast(lookup(df.sparkSession, owner)), "slot").select(*df.columns, "slot", "shard")


def op9_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return assign(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.octet_length("text"), F.lit(0)).cast("long").alias("n_bytes")))


def op9_sql() -> str:
    listed = ",".join(map(str, fill([f"shard-{i}" for i in range(SHARDS)])))
    return f"""
        WITH owner AS (SELECT string_split('{listed}', ',') AS shard),
        placed AS (SELECT doc_id, coalesce(strlen(text), 0)::BIGINT AS n_bytes,
                          ('0x' || substr(md5(coalesce(doc_id::VARCHAR, '')), 1, 12))::BIGINT % {SLOTS} AS slot
                   FROM documents)
        SELECT doc_id, n_bytes, slot, shard[slot + 1]::INTEGER AS shard FROM placed, owner"""
