"""Rating views over orders: user, item, domain, stars, ts, step.

A user's latest line of an item is the rating. ``visible`` hides one domain of
all users but the straddlers, whose keys divide by ``mod``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from .stages import table

SOURCE_TYPES = ("ECONOMY", "STANDARD", "PROMO")
MICRO = [
    ("ana", "m1", 5, 1), ("ana", "m3", 2, 3), ("bob", "m1", 5, 1), ("bob", "m2", 5, 2), ("bob", "m3", 1, 3), ("cec", "m2", 4, 1), ("cec", "m3", 2, 2), ("cec", "b1", 4, 3), ("cec", "b3", 2, 4),
    ("dan", "b1", 5, 1), ("dan", "b2", 5, 2), ("dan", "b3", 1, 3), ("eve", "b2", 5, 1), ("eve", "b4", 4, 2), ("eve", "b5", 1, 3), ("fay", "m1", 5, 1), ("fay", "m4", 4, 2), ("fay", "m5", 1, 3),
]
MICRO_TWO_PATHS = [("ana", "m1", 5, 1), ("ana", "m2", 5, 1), ("ana", "m3", 1, 1), ("bob", "m1", 5, 1), ("bob", "m3", 4, 1), ("bob", "m6", 1, 1), ("cec", "m2", 5, 1), ("cec", "b1", 5, 1), ("cec", "b2", 2, 1), ("dan", "m3", 4, 1), ("dan", "b1", 5, 1), ("dan", "b3", 1, 1)]


def micro(spark: SparkSession, rows: list[tuple] = MICRO) -> DataFrame:
    df = spark.createDataFrame(rows, "user string, item string, stars int, step int")
    return df.withColumn("domain", F.when(F.col("item").startswith("m"), "src").otherwise("tgt"))


def month_step(ts: Column) -> Column:
    return (F.year(ts) - 1995) * 12 + F.month(ts) - 1


def planted_stars(nation: Column, size: Column, quantity: Column) -> Column:
    """Stars with a taste that both domains share: users and items on a circle of five, and a little noise."""
    d = F.abs(nation % 5 - size % 5)
    q = quantity.cast("int") % 5
    noise = F.when(q == 0, -1).when(q == 1, 1).otherwise(0)
    return F.greatest(F.lit(1), F.least(F.lit(5), 5 - 2 * F.least(d, 5 - d) + noise)).cast("int")


def raw_stars(quantity: Column) -> Column:
    return (1 + F.floor((quantity.cast("int") - 1) / 10)).cast("int")


def ratings(spark: SparkSession, sf_dir: str, stars: str = "planted", mod: int | None = None, year: int | None = None) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_linenumber", "l_quantity", "l_shipdate")
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    if year:
        orders = orders.where((F.col("o_orderdate") >= f"{year}-01-01") & (F.col("o_orderdate") < f"{year + 1}-01-01"))
    last = F.max(F.struct("l_shipdate", "l_orderkey", "l_linenumber", "l_quantity", "o_orderdate")).alias("x")
    latest = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).groupBy(F.col("o_custkey").alias("user"), F.col("l_partkey").alias("item")).agg(last)
    part = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("item"), F.when(F.col("p_type").isin(*SOURCE_TYPES), "src").otherwise("tgt").alias("domain"), "p_size")
    r = latest.join(part, "item")
    if mod:
        seen = (F.col("user") % mod == 0) | ((F.col("user") % 2 == 1) & (F.col("domain") == "src")) | ((F.col("user") % 2 == 0) & (F.col("domain") == "tgt"))
        r = r.where(seen)
    if stars == "planted":
        people = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("user"), "c_nationkey")
        r = r.join(people, "user").withColumn("stars", planted_stars(F.col("c_nationkey"), F.col("p_size"), F.col("x.l_quantity")))
    else:
        r = r.withColumn("stars", raw_stars(F.col("x.l_quantity")))
    return r.select("user", "item", "domain", "stars", F.col("x.o_orderdate").alias("ts"), month_step(F.col("x.o_orderdate")).alias("step"))


def layered(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All six tiers occur: few straddlers, one year."""
    return ratings(spark, sf_dir, mod=20, year=1998)


def dense(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Many straddlers with long profiles: accuracy and sparsity."""
    return ratings(spark, sf_dir, mod=5)


def event_ratings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events as ratings: the latest of a user's events with an item."""
    stars = F.expr("CASE event_type WHEN 'purchase' THEN 5 WHEN 'signup' THEN 4 WHEN 'click' THEN 3 WHEN 'view' THEN 2 ELSE 1 END")
    k = F.from_json("props", "k INT")["k"].cast("long")
    last = F.max(F.struct("ts", "event_id", stars.alias("stars"))).alias("x")
    e = table(spark, sf_dir, "events").select(F.col("user_id").alias("user"), k.alias("item"), "ts", "event_id", "event_type").groupBy("user", "item").agg(last)
    return e.select("user", "item", F.when(F.col("item") < 50, "src").otherwise("tgt").alias("domain"), "x.stars", "x.ts", F.dayofmonth("x.ts").alias("step"))
