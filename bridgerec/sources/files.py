"""Importing ratings, sinks, and a generated source with a planted taste."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession, functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

RATING = "user long, item long, domain string, stars int, ts timestamp, step int"


def import_ratings(spark: SparkSession, path: str, fmt: str) -> tuple[DataFrame, DataFrame]:
    """(rows, rejects): rows under the rating schema with 1 to 5 stars; what doesn't fit is kept apart, as read."""
    reader = spark.read.schema(RATING + ", _corrupt_record string").option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_corrupt_record")
    df = (reader.option("header", True) if fmt == "csv" else reader).format(fmt).load(path) if fmt in ("csv", "json") else spark.read.schema(RATING).format(fmt).load(path).withColumn("_corrupt_record", F.lit(None).cast("string"))
    df = df.withColumn("ok", F.col("_corrupt_record").isNull() & F.col("stars").between(1, 5) & F.col("user").isNotNull() & F.col("item").isNotNull())
    return df.where("ok").drop("ok", "_corrupt_record"), df.where("ok is null or not ok").drop("ok")


def write(df: DataFrame, path: str, by: list[str] | None = None, fmt: str = "parquet") -> None:
    w = df.write.mode("overwrite").format(fmt)
    (w.partitionBy(*by) if by else w).save(path)


def write_bucketed(df: DataFrame, name: str, key: str, buckets: int) -> None:
    """A table whose later joins and aggregates on ``key`` need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(name)


def serve(df: DataFrame, path: str) -> None:
    """Lists for serving: a JSON line for each user, items by rank. ``df``: user, item, pred, rank."""
    entry = F.struct("rank", "item", F.round("pred", 6).alias("pred"))
    df.groupBy("user").agg(F.sort_array(F.collect_list(entry)).alias("items")).write.mode("overwrite").json(path)


class PlantedRatings(DataSource):
    """spark.read.format("planted_ratings").options(users=…, items=…, per_user=…, parts=…): ratings that follow circles of taste."""

    @classmethod
    def name(cls) -> str:
        return "planted_ratings"

    def schema(self) -> str:
        return "user long, item long, domain string, stars int, step int"

    def reader(self, schema) -> DataSourceReader:
        return PlantedReader({k: int(v) for k, v in self.options.items() if str(v).isdigit()})


class PlantedReader(DataSourceReader):
    def __init__(self, o: dict[str, int]):
        self.users, self.items, self.per, self.parts = o.get("users", 100), o.get("items", 50), o.get("per_user", o.get("peruser", 10)), o.get("parts", 2)

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(i) for i in range(self.parts)]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        for u in range(partition.value, self.users, self.parts):
            seen = set()
            for k in range(self.per):
                i = (u * 31 + k * k * 17 + k * 7) % self.items
                if i not in seen:
                    seen.add(i)
                    d = abs(u % 5 - i % 5)
                    yield u, i, "src" if i % 2 else "tgt", 5 - 2 * min(d, 5 - d), k
