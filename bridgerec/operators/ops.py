"""Relational helpers: join strategies, range, interval and as-of joins, top-k, dedup, samples, SQL views."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window, functions as F

from ..functions.rng import uniform
from ..sources.stages import table

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events")


def join(left: DataFrame, right: DataFrame, on: Column, strategy: str) -> DataFrame:
    """A join with a strategy hint; ``broadcast`` only for tables of a fixed size."""
    return left.join(right.hint(strategy), on)


def range_join(left: DataFrame, starts: DataFrame, value: str, start: str, width: int) -> DataFrame:
    """Rows whose value lies in [start, start + width): an equi-join on buckets of the width, then the exact test."""
    a = left.withColumn("__b", F.explode(F.array(F.floor(F.col(value) / width), F.floor(F.col(value) / width) - 1)))
    b = starts.withColumn("__b", F.floor(F.col(start) / width))
    return a.join(b, "__b").where((F.col(value) >= F.col(start)) & (F.col(value) < F.col(start) + width)).drop("__b")


def interval_join(events: DataFrame, key: str, ident: str, ts: str, seconds: int) -> DataFrame:
    """(a, b): events of one key, b at most ``seconds`` after a. Time buckets keep a hot key's rows apart."""
    e = events.select(F.col(key).alias("k"), F.col(ident).alias("id"), F.col(ts).cast("timestamp").alias("t")).withColumn("bucket", F.floor(F.unix_micros("t") / (seconds * 1_000_000)))
    a = e.select("k", F.col("id").alias("a"), F.col("t").alias("ta"), F.explode(F.array("bucket", F.col("bucket") + 1)).alias("bucket"))
    b = e.select("k", F.col("id").alias("b"), F.col("t").alias("tb"), "bucket")
    return a.join(b, ["k", "bucket"]).where((F.col("a") != F.col("b")) & (F.col("tb") >= F.col("ta")) & (F.unix_micros("tb") - F.unix_micros("ta") <= seconds * 1_000_000)).select("a", "b")


def asof(left: DataFrame, right: DataFrame, on: list[str], by: str, value: str) -> DataFrame:
    """Each left row with the right row's value of the latest ``by`` not after its own: one union, one sorted pass."""
    cols = [c for c in left.columns if c not in (*on, by)]
    u = left.select(*on, by, *cols, F.lit(None).alias(value), F.lit(1).alias("__side")).unionByName(right.select(*on, by, value, F.lit(0).alias("__side")), allowMissingColumns=True)
    w = Window.partitionBy(*on).orderBy(by, "__side").rowsBetween(Window.unboundedPreceding, 0)
    return u.withColumn(value, F.last(value, ignorenulls=True).over(w)).where("__side = 1").drop("__side")


def top_k(df: DataFrame, by: list[str], order: list, k: int) -> DataFrame:
    return df.withColumn("__r", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where(F.col("__r") <= k).drop("__r")


def latest(df: DataFrame, by: list[str], order: list[str]) -> DataFrame:
    """The row with the largest ``order`` of each key, by one partial aggregate."""
    rest = [c for c in df.columns if c not in (*by, *order)]
    return df.groupBy(*by).agg(F.max(F.struct(*order, *rest)).alias("x")).select(*by, "x.*")


def set_sizes(df: DataFrame, key: str, item: str) -> DataFrame:
    """(a, b, both, either): sizes of intersection and union of the sets of any two keys, a <= b, that share an item: by counting shared items."""
    g = df.select(F.col(key).alias("k"), F.col(item).alias("v")).distinct()
    n = g.groupBy("k").agg(F.count("*").alias("n"))
    both = g.select(F.col("k").alias("a"), "v").join(g.select(F.col("k").alias("b"), "v"), "v").where("a <= b").groupBy("a", "b").agg(F.count("*").alias("both"))
    x = both.join(n.select(F.col("k").alias("a"), F.col("n").alias("na")), "a").join(n.select(F.col("k").alias("b"), F.col("n").alias("nb")), "b")
    return x.select("a", "b", "both", (F.col("na") + F.col("nb") - F.col("both")).alias("either"))


def vector_cosine(asked: DataFrame, vecs: DataFrame, blocks: int = 16) -> DataFrame:
    """(a, b, sim): each asked vector with all others of its label: an optional content edge. A label is cut into blocks, each of which all its asked vectors meet."""

    def dot(x: str, y: str) -> Column:
        return F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, v: s + v)

    a = asked.select("label", F.col("vec_id").alias("a"), F.col("embedding").alias("x"), F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("block"))
    b = vecs.select("label", F.col("vec_id").alias("b"), F.col("embedding").alias("y"), F.pmod(F.hash("vec_id"), F.lit(blocks)).alias("block"))
    return a.join(b, ["label", "block"]).where("a <> b").select("a", "b", F.round(dot("x", "y") / F.sqrt(dot("x", "x") * dot("y", "y")), 4).alias("sim"))


def hash_sample(df: DataFrame, key: str, share: float, seed: str) -> DataFrame:
    return df.where(uniform(seed, F.lit("sample"), F.col(key)) < share)


def register(spark: SparkSession, sf_dir: str) -> None:
    """The tables as temporary views, and SQL functions of the methods."""
    for t in TABLES:
        table(spark, sf_dir, t).createOrReplaceTempView(t)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION agree_norm(agree BIGINT, n_a BIGINT, n_b BIGINT, n_common BIGINT) RETURNS DOUBLE RETURN agree / (n_a + n_b - n_common)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION laplace(u DOUBLE, scale DOUBLE) RETURNS DOUBLE RETURN -scale * sign(u - 0.5) * ln(1 - 2 * abs(u - 0.5))")


def register_methods(world) -> None:
    """What the methods make of a rating view, as temporary views: ratings, pair_edges, tiers, cross_sim, mapping, profiles."""
    for name, df in {"ratings": world.r, "pair_edges": world.pairs, "tiers": world.tiers, "cross_sim": world.cross, "mapping": world.mapping, "profiles": world.profile}.items():
        df.createOrReplaceTempView(name)


def sql(spark: SparkSession, sf_dir: str, text: str) -> DataFrame:
    register(spark, sf_dir)
    return spark.sql(text)
