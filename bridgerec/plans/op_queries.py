"""Operators around the methods, each with SQL: joins, aggregates, windows, sets, functions, nested data."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from ..functions import rng
from ..operators import ops
from ..sources.stages import table

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
SEED = "bridgerec"


class Tables:
    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.dir = spark, sf_dir

    def __getattr__(self, name: str) -> DataFrame:
        return table(self.spark, self.dir, name)


def op(name: str, sql: str) -> Callable:
    def add(f: Callable[[Tables], DataFrame]) -> Callable:
        QUERIES[f"op_{name}"] = lambda spark, sf_dir: f(Tables(spark, sf_dir))
        ORACLES[f"op_{name}"] = sql
        return f

    return add




def key() -> F.Column:
    return F.col("o_custkey")


def by_user() -> Window:
    return Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")


def whole() -> Window:
    return by_user().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)


SQL_W = "PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey"
BANDS = [(0, 909), (950, 959), (990, 99999)]

op("scan_parquet", "SELECT n_nationkey, n_name, n_regionkey FROM nation")(lambda t: t.nation.select("n_nationkey", "n_name", "n_regionkey"))
op("scan_pushdown", "SELECT o_orderkey, o_custkey FROM orders WHERE o_orderdate >= TIMESTAMP '1998-01-01' AND o_custkey > 100")(lambda t: t.orders.where((F.col("o_orderdate") >= "1998-01-01") & (key() > 100)).select("o_orderkey", "o_custkey"))
op("project_stars", "SELECT l_orderkey, l_linenumber, (1 + (l_quantity::INTEGER - 1) // 10)::INTEGER AS stars, CASE WHEN l_discount > 0.05 THEN 'high' ELSE 'low' END AS band FROM lineitem")(lambda t: t.lineitem.select("l_orderkey", "l_linenumber", (1 + F.floor((F.col("l_quantity").cast("int") - 1) / 10)).cast("int").alias("stars"), F.when(F.col("l_discount") > 0.05, "high").otherwise("low").alias("band")))
op("filter_window", "SELECT o_orderkey FROM orders WHERE o_orderdate BETWEEN TIMESTAMP '1996-01-01' AND TIMESTAMP '1996-06-30' AND o_orderstatus IN ('O', 'F') AND NOT o_totalprice IS NULL")(lambda t: t.orders.where(F.col("o_orderdate").between("1996-01-01", "1996-06-30") & F.col("o_orderstatus").isin("O", "F") & F.col("o_totalprice").isNotNull()).select("o_orderkey"))
op("filter_name", "SELECT p_partkey FROM part WHERE p_name LIKE '%red%' OR regexp_matches(p_name, '^b.*t$') OR starts_with(p_name, 'green')")(lambda t: t.part.where(F.col("p_name").like("%red%") | F.col("p_name").rlike("^b.*t$") | F.col("p_name").startswith("green")).select("p_partkey"))
op("join_broadcast", "SELECT n_name, r_name FROM nation JOIN region ON n_regionkey = r_regionkey")(lambda t: ops.join(t.nation, t.region, F.col("n_regionkey") == F.col("r_regionkey"), "broadcast").select("n_name", "r_name"))
JOINED = "SELECT o_orderkey, c_name FROM orders JOIN customer ON o_custkey = c_custkey"
for hint in ("merge", "shuffle_hash"):
    op(f"join_{hint}", JOINED)(lambda t, hint=hint: ops.join(t.orders, t.customer, key() == F.col("c_custkey"), hint).select("o_orderkey", "c_name"))
op("join_theta_residual", "SELECT a.o_custkey, count(*) AS n FROM orders a JOIN orders b ON a.o_custkey = b.o_custkey AND a.o_orderkey < b.o_orderkey GROUP BY a.o_custkey")(lambda t: t.orders.select("o_custkey", F.col("o_orderkey").alias("a")).join(t.orders.select("o_custkey", F.col("o_orderkey").alias("b")), "o_custkey").where("a < b").groupBy("o_custkey").agg(F.count("*").alias("n")))
op("join_theta", "SELECT p_partkey, lo FROM part JOIN (VALUES (0, 909), (950, 959), (990, 99999)) v(lo, hi) ON p_retailprice >= lo AND p_retailprice <= hi")(lambda t: t.part.join(F.broadcast(t.spark.createDataFrame(BANDS, "lo int, hi int")), (F.col("p_retailprice") >= F.col("lo")) & (F.col("p_retailprice") <= F.col("hi"))).select("p_partkey", "lo"))
for kind, sql in (("left", "LEFT"), ("right", "RIGHT"), ("full", "FULL")):
    op(f"join_{kind}", f"SELECT c_custkey, count(o_orderkey) AS n FROM customer {sql} JOIN (SELECT * FROM orders WHERE o_totalprice > 200000) o ON o_custkey = c_custkey GROUP BY c_custkey")(lambda t, kind=kind: t.customer.join(t.orders.where("o_totalprice > 200000"), key() == F.col("c_custkey"), "full_outer" if kind == "full" else kind).groupBy("c_custkey").agg(F.count("o_orderkey").alias("n")))
op("join_semi", "SELECT c_custkey FROM customer WHERE EXISTS (FROM orders WHERE o_custkey = c_custkey)")(lambda t: t.customer.join(t.orders, key() == F.col("c_custkey"), "left_semi").select("c_custkey"))
op("join_anti", "SELECT p_partkey FROM part WHERE NOT EXISTS (FROM lineitem WHERE l_partkey = p_partkey AND l_quantity > 45)")(lambda t: t.part.join(t.lineitem.where("l_quantity > 45"), F.col("l_partkey") == F.col("p_partkey"), "left_anti").select("p_partkey"))
op("param_grid", "SELECT e, f FROM (SELECT DISTINCT l_discount AS e FROM lineitem), (SELECT DISTINCT l_linenumber AS f FROM lineitem)")(lambda t: t.lineitem.select(F.col("l_discount").alias("e")).distinct().crossJoin(F.broadcast(t.lineitem.select(F.col("l_linenumber").alias("f")).distinct())))
op("join_range", "SELECT p_partkey, lo FROM part JOIN (SELECT unnest(range(0, 60, 10)) lo) ON p_size >= lo AND p_size < lo + 10")(lambda t: ops.range_join(t.part.select("p_partkey", "p_size"), t.spark.range(0, 60, 10).select(F.col("id").alias("lo")), "p_size", "lo", 10).select("p_partkey", "lo"))
op("join_interval", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id <> b.event_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 30 MINUTE")(lambda t: ops.interval_join(t.events, "user_id", "event_id", "ts", 1800))
op("join_asof", "SELECT event_id, o_orderkey FROM events ASOF LEFT JOIN (SELECT o_custkey, o_orderdate, max(o_orderkey) o_orderkey FROM orders GROUP BY ALL) o ON user_id = o_custkey AND ts >= o_orderdate")(lambda t: ops.asof(t.events.select("event_id", F.col("user_id").alias("k"), "ts"), t.orders.groupBy(key().alias("k"), F.col("o_orderdate").alias("ts")).agg(F.max("o_orderkey").alias("o_orderkey")), ["k"], "ts", "o_orderkey").select("event_id", "o_orderkey"))
op("join_lateral", "SELECT r_name, n_name FROM region, LATERAL (SELECT n_name FROM nation WHERE n_regionkey = r_regionkey ORDER BY n_name LIMIT 2)")(lambda t: t.region.lateralJoin(t.nation.where(F.col("n_regionkey") == F.col("r_regionkey").outer()).orderBy("n_name").limit(2)).select("r_name", "n_name"))
op("agg_basic", "SELECT o_custkey, sum(o_totalprice)::DECIMAL(18,2)::DOUBLE AS total, count(*) AS n, round(avg(o_totalprice), 6) AS mean, min(o_orderdate) AS first, max(o_orderdate) AS last FROM orders GROUP BY o_custkey")(lambda t: t.orders.groupBy("o_custkey").agg(F.round(F.sum("o_totalprice"), 2).alias("total"), F.count("*").alias("n"), F.round(F.avg("o_totalprice"), 6).alias("mean"), F.min("o_orderdate").alias("first"), F.max("o_orderdate").alias("last")))
op("agg_collect", "SELECT o_custkey, array_to_string(list_sort(list(o_orderkey)), ',') AS orders, array_to_string(list_sort(list(DISTINCT o_orderstatus)), ',') AS states FROM orders GROUP BY o_custkey")(lambda t: t.orders.groupBy("o_custkey").agg(F.array_join(F.sort_array(F.collect_list("o_orderkey")).cast("array<string>"), ",").alias("orders"), F.array_join(F.sort_array(F.collect_set("o_orderstatus")), ",").alias("states")))
op("agg_distinct", "SELECT count(DISTINCT o_custkey) AS users, count(DISTINCT o_orderpriority) AS levels FROM orders")(lambda t: t.orders.agg(F.count_distinct("o_custkey").alias("users"), F.count_distinct("o_orderpriority").alias("levels")))
op("agg_filtered", "SELECT l_returnflag, count(*) FILTER (WHERE l_discount > 0.05) AS n, bool_or(l_tax > 0.07) AS taxed FROM lineitem GROUP BY l_returnflag")(lambda t: t.lineitem.groupBy("l_returnflag").agg(F.count_if(F.col("l_discount") > 0.05).alias("n"), F.bool_or(F.col("l_tax") > 0.07).alias("taxed")))
op("agg_stats", "SELECT l_linestatus, round(stddev_samp(l_quantity), 6) AS sd, round(var_pop(l_quantity), 6) AS var, round(corr(l_quantity, l_tax), 6) AS r, round(covar_pop(l_quantity, l_tax), 6) AS cov FROM lineitem GROUP BY l_linestatus")(lambda t: t.lineitem.groupBy("l_linestatus").agg(F.round(F.stddev_samp("l_quantity"), 6).alias("sd"), F.round(F.var_pop("l_quantity"), 6).alias("var"), F.round(F.corr("l_quantity", "l_tax"), 6).alias("r"), F.round(F.covar_pop("l_quantity", "l_tax"), 6).alias("cov")))
op("max_by", "SELECT o_custkey, o_orderkey AS best FROM orders QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey DESC) = 1")(lambda t: t.orders.groupBy("o_custkey").agg(F.max_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("best")))
op("percentile", "SELECT o_orderstatus, quantile_cont(o_totalprice, 0.9) AS p90, median(o_totalprice) AS mid FROM orders GROUP BY o_orderstatus")(lambda t: t.orders.groupBy("o_orderstatus").agg(F.percentile("o_totalprice", F.lit(0.9)).alias("p90"), F.median("o_totalprice").alias("mid")))
for kind in ("rollup", "cube"):
    op(kind, f"SELECT l_returnflag, l_linestatus, count(*) AS n, grouping_id(l_returnflag, l_linestatus)::BIGINT AS g FROM lineitem GROUP BY {kind.upper()} (l_returnflag, l_linestatus)")(lambda t, kind=kind: getattr(t.lineitem, kind)("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.grouping_id("l_returnflag", "l_linestatus").alias("g")))
op("grouping_sets", "SELECT n_regionkey, n_name, count(*) AS n FROM nation GROUP BY GROUPING SETS ((n_regionkey), (n_name))")(lambda t: t.nation.groupingSets([["n_regionkey"], ["n_name"]], "n_regionkey", "n_name").agg(F.count("*").alias("n")))
op("pivot", "SELECT l_returnflag, count(*) FILTER (WHERE l_linestatus = 'O') AS O, count(*) FILTER (WHERE l_linestatus = 'F') AS F FROM lineitem GROUP BY l_returnflag")(lambda t: t.lineitem.groupBy("l_returnflag").pivot("l_linestatus", ["O", "F"]).agg(F.count("l_quantity")).na.fill(0))
op("unpivot", "SELECT p_partkey, 'size' AS what, p_size::DOUBLE AS value FROM part UNION ALL SELECT p_partkey, 'price', p_retailprice FROM part")(lambda t: t.part.select("p_partkey", F.col("p_size").cast("double").alias("size"), F.col("p_retailprice").alias("price")).unpivot("p_partkey", ["size", "price"], "what", "value"))
op("having", "SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey HAVING count(*) >= 10")(lambda t: t.orders.groupBy("o_custkey").agg(F.count("*").alias("n")).where("n >= 10"))
op("row_number", f"SELECT o_orderkey, row_number() OVER ({SQL_W})::INTEGER AS nth FROM orders")(lambda t: t.orders.select("o_orderkey", F.row_number().over(by_user()).alias("nth")))
op("rank", "SELECT p_partkey, rank() OVER (PARTITION BY p_brand ORDER BY p_size)::INTEGER AS rk FROM part")(lambda t: t.part.select("p_partkey", F.rank().over(Window.partitionBy("p_brand").orderBy("p_size")).alias("rk")))
op("dense_rank_step", "SELECT o_orderkey, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderdate)::INTEGER AS step FROM orders")(lambda t: t.orders.select("o_orderkey", F.dense_rank().over(Window.partitionBy("o_custkey").orderBy("o_orderdate")).alias("step")))
op("ntile", "SELECT p_partkey, ntile(4) OVER (PARTITION BY p_type ORDER BY p_partkey)::INTEGER AS q FROM part")(lambda t: t.part.select("p_partkey", F.ntile(4).over(Window.partitionBy("p_type").orderBy("p_partkey")).alias("q")))
op("percent_rank", "SELECT p_partkey, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM part WINDOW w AS (PARTITION BY p_type ORDER BY p_size)")(lambda t: t.part.select("p_partkey", F.round(F.percent_rank().over(Window.partitionBy("p_type").orderBy("p_size")), 6).alias("pr"), F.round(F.cume_dist().over(Window.partitionBy("p_type").orderBy("p_size")), 6).alias("cd")))
op("lag_lead", f"SELECT o_orderkey, lag(o_orderkey) OVER ({SQL_W}) AS before, lead(o_orderkey) OVER ({SQL_W}) AS after FROM orders")(lambda t: t.orders.select("o_orderkey", F.lag("o_orderkey").over(by_user()).alias("before"), F.lead("o_orderkey").over(by_user()).alias("after")))
op("first_last", f"SELECT o_orderkey, first_value(o_orderkey) OVER w AS a, last_value(o_orderkey) OVER w AS z, nth_value(o_orderkey, 2) OVER w AS second FROM orders WINDOW w AS ({SQL_W} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")(lambda t: t.orders.select("o_orderkey", F.first("o_orderkey").over(whole()).alias("a"), F.last("o_orderkey").over(whole()).alias("z"), F.nth_value("o_orderkey", 2).over(whole()).alias("second")))
op("running_sum", f"SELECT o_orderkey, round(sum(o_totalprice) OVER ({SQL_W} ROWS UNBOUNDED PRECEDING), 2) AS total FROM orders")(lambda t: t.orders.select("o_orderkey", F.round(F.sum("o_totalprice").over(by_user().rowsBetween(Window.unboundedPreceding, 0)), 2).alias("total")))
op("rows_frame", f"SELECT o_orderkey, round(avg(o_totalprice) OVER ({SQL_W} ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS mean FROM orders")(lambda t: t.orders.select("o_orderkey", F.round(F.avg("o_totalprice").over(by_user().rowsBetween(-2, 0)), 4).alias("mean")))
op("range_frame", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY d RANGE BETWEEN 90 PRECEDING AND CURRENT ROW) AS n FROM (SELECT *, date_diff('day', DATE '1990-01-01', o_orderdate::DATE) d FROM orders)")(lambda t: t.orders.withColumn("d", F.datediff(F.to_date("o_orderdate"), F.lit("1990-01-01").cast("date"))).select("o_orderkey", F.count("*").over(Window.partitionBy("o_custkey").orderBy("d").rangeBetween(-90, 0)).alias("n")))
op("sort", "SELECT c_custkey, c_mktsegment FROM customer ORDER BY c_mktsegment DESC NULLS LAST, c_custkey")(lambda t: t.customer.select("c_custkey", "c_mktsegment").orderBy(F.desc_nulls_last("c_mktsegment"), "c_custkey"))
op("topk_global", "SELECT p_partkey, p_retailprice FROM part ORDER BY p_retailprice DESC, p_partkey LIMIT 10 OFFSET 5")(lambda t: t.part.select("p_partkey", "p_retailprice").orderBy(F.desc("p_retailprice"), "p_partkey").offset(5).limit(10))
op("topk_group", "SELECT p_brand, p_partkey FROM part QUALIFY row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) <= 3")(lambda t: ops.top_k(t.part, ["p_brand"], [F.desc("p_retailprice"), "p_partkey"], 3).select("p_brand", "p_partkey"))
#: The first months and the last: some users order in both.
SRC, TGT = "SELECT o_custkey FROM orders WHERE o_orderdate < TIMESTAMP '1995-06-01'", "SELECT o_custkey FROM orders WHERE o_orderdate >= TIMESTAMP '2001-03-01'"


def halves(t: Tables) -> tuple[DataFrame, DataFrame]:
    return t.orders.where(F.col("o_orderdate") < "1995-06-01").select("o_custkey"), t.orders.where(F.col("o_orderdate") >= "2001-03-01").select("o_custkey")


for name, sql, f in (
    ("union_all", "UNION ALL", lambda a, b: a.unionByName(b)), ("union_distinct", "UNION", lambda a, b: a.union(b).distinct()), ("intersect", "INTERSECT", lambda a, b: a.intersect(b)),
    ("intersect_all", "INTERSECT ALL", lambda a, b: a.intersectAll(b)), ("except", "EXCEPT", lambda a, b: a.subtract(b)), ("except_all", "EXCEPT ALL", lambda a, b: a.exceptAll(b)),
):
    op(name, f"{SRC} {sql} {TGT}")(lambda t, f=f: f(*halves(t)))
op("dedup_latest", "SELECT l_partkey, l_orderkey FROM lineitem QUALIFY row_number() OVER (PARTITION BY l_partkey ORDER BY l_shipdate DESC, l_orderkey DESC) = 1")(lambda t: ops.latest(t.lineitem, ["l_partkey"], ["l_shipdate", "l_orderkey"]).select("l_partkey", "l_orderkey"))
op("math", "SELECT p_partkey, round(exp(-0.1 * p_size), 6) AS e, round(ln(p_size), 6) AS l, round(sqrt(p_size) + pow(p_size, 2), 6) AS s, sign(p_size - 25)::DOUBLE AS g, greatest(p_size, 20) AS hi, least(p_size, 20) AS lo, p_size % 7 AS m FROM part")(lambda t: t.part.select("p_partkey", F.round(F.exp(-0.1 * F.col("p_size")), 6).alias("e"), F.round(F.ln("p_size"), 6).alias("l"), F.round(F.sqrt("p_size") + F.pow("p_size", F.lit(2)), 6).alias("s"), F.signum(F.col("p_size") - 25).alias("g"), F.greatest("p_size", F.lit(20)).alias("hi"), F.least("p_size", F.lit(20)).alias("lo"), F.pmod("p_size", F.lit(7)).alias("m")))
U = f"(('0x' || substr(md5('{SEED}|x|' || p_partkey), 1, 12))::BIGINT + 0.5) / 281474976710656.0"
op("hash_uniform", f"SELECT p_partkey, round({U}, 6) AS u FROM part")(lambda t: t.part.select("p_partkey", F.round(rng.uniform(SEED, F.lit("x"), F.col("p_partkey")), 6).alias("u")))
op("gumbel", f"SELECT p_partkey, round(-ln(-ln({U})), 6) AS g FROM part")(lambda t: t.part.select("p_partkey", F.round(rng.gumbel(SEED, F.lit("x"), F.col("p_partkey")), 6).alias("g")))
op("laplace", f"SELECT p_partkey, round(-2.0 * sign({U} - 0.5) * ln(1 - 2 * abs({U} - 0.5)), 6) AS x FROM part")(lambda t: t.part.select("p_partkey", F.round(rng.laplace(F.lit(2.0), SEED, F.lit("x"), F.col("p_partkey")), 6).alias("x")))
op("string", "SELECT p_partkey, upper(split_part(p_name, ' ', 1)) AS a, concat_ws('-', p_brand, p_type) AS b, regexp_extract(p_brand, '([0-9]+)', 1) AS c, regexp_replace(p_name, '[aeiou]', '', 'g') AS d, lpad(p_size::VARCHAR, 3, '0') AS e, length(p_name)::INTEGER AS n, md5(p_name) AS h FROM part")(lambda t: t.part.select("p_partkey", F.upper(F.split("p_name", " ")[0]).alias("a"), F.concat_ws("-", "p_brand", "p_type").alias("b"), F.regexp_extract("p_brand", "([0-9]+)", 1).alias("c"), F.regexp_replace("p_name", "[aeiou]", "").alias("d"), F.lpad(F.col("p_size").cast("string"), 3, "0").alias("e"), F.length("p_name").alias("n"), F.md5("p_name").alias("h")))
op("date", "SELECT o_orderkey, year(o_orderdate)::INTEGER AS y, month(o_orderdate)::INTEGER AS m, ((year(o_orderdate) - 1995) * 12 + month(o_orderdate) - 1)::INTEGER AS step, date_diff('day', DATE '1992-01-01', o_orderdate::DATE)::INTEGER AS d, epoch(o_orderdate)::BIGINT AS s FROM orders")(lambda t: t.orders.select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), ((F.year("o_orderdate") - 1995) * 12 + F.month("o_orderdate") - 1).alias("step"), F.datediff(F.to_date("o_orderdate"), F.lit("1992-01-01").cast("date")).alias("d"), F.unix_timestamp(F.col("o_orderdate").cast("timestamp")).alias("s")))
op("explode_genres", "SELECT p_partkey, unnest(string_split(p_name, ' ')) AS genre FROM part")(lambda t: t.part.select("p_partkey", F.explode(F.split("p_name", " ")).alias("genre")))
op("array_hof", "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x)), 4) AS sq, len(list_filter(embedding, lambda x: x > 0))::INTEGER AS pos FROM embeddings")(lambda t: t.embeddings.select("vec_id", F.round(F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double")), 4).alias("sq"), F.size(F.filter("embedding", lambda x: x > 0)).alias("pos")))
op("array_sets", """WITH g AS (SELECT DISTINCT o_orderpriority k, o_custkey v FROM orders WHERE o_totalprice > 300000), n AS (SELECT k, count(*) n FROM g GROUP BY k)
    SELECT a.k AS a, b.k AS b, count(*) AS both, any_value(x.n) + any_value(y.n) - count(*) AS either FROM g a JOIN g b ON a.v = b.v AND a.k <= b.k JOIN n x ON x.k = a.k JOIN n y ON y.k = b.k GROUP BY a.k, b.k""")(lambda t: ops.set_sizes(t.orders.where("o_totalprice > 300000"), "o_orderpriority", "o_custkey"))
op("vector_cosine", "SELECT a.vec_id AS a, b.vec_id AS b, round(list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 4) AS sim FROM embeddings a JOIN embeddings b ON a.label = b.label AND a.vec_id <> b.vec_id WHERE a.vec_id % 100 = 0")(lambda t: ops.vector_cosine(t.embeddings.where("vec_id % 100 = 0"), t.embeddings))
op("approx", "SELECT count(DISTINCT o_custkey) AS users, true AS close FROM orders")(lambda t: t.orders.agg(F.count_distinct("o_custkey").alias("users"), F.approx_count_distinct("o_custkey", 0.05).alias("about"), F.percentile("o_totalprice", F.lit(0.5)).alias("mid"), F.percentile_approx("o_totalprice", F.lit(0.5), F.lit(10_000)).alias("near")).select("users", ((F.abs(F.col("about") / F.col("users") - 1) < 0.15) & (F.abs(F.col("near") / F.col("mid") - 1) < 0.01)).alias("close")))
op("map_neighbours", "SELECT n_regionkey, count(*)::INTEGER AS n, min(n_name) FILTER (WHERE n_nationkey % 2 = 0) AS even FROM nation GROUP BY n_regionkey")(lambda t: t.nation.groupBy("n_regionkey").agg(F.map_from_entries(F.collect_list(F.struct("n_nationkey", "n_name"))).alias("m")).select("n_regionkey", F.size(F.map_keys("m")).alias("n"), F.array_min(F.map_values(F.map_filter("m", lambda k, v: k % 2 == 0))).alias("even")))
op("json_props", "SELECT event_id, json_extract(props, '$.k')::BIGINT AS k FROM events")(lambda t: t.events.select("event_id", F.from_json("props", "k BIGINT")["k"].alias("k")))
op("null_safe", "SELECT o_orderkey, coalesce(nullif(o_orderstatus, 'O'), 'open') AS s, o_totalprice / nullif(o_custkey % 3, 0) AS q, o_orderstatus IS NOT DISTINCT FROM 'F' AS f FROM orders")(lambda t: t.orders.select("o_orderkey", F.coalesce(F.nullif("o_orderstatus", F.lit("O")), F.lit("open")).alias("s"), F.try_divide("o_totalprice", key() % 3).alias("q"), F.col("o_orderstatus").eqNullSafe("F").alias("f")))
SUB = "SELECT o_orderkey FROM orders o WHERE o_totalprice > (SELECT avg(o_totalprice) FROM orders) AND o_custkey IN (SELECT c_custkey FROM customer WHERE c_acctbal > 0) AND EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o.o_orderkey AND l_quantity > 40)"
CTE = "WITH per AS (SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey) SELECT n, count(*) AS users FROM per GROUP BY n"
for name, text in (("sql_subquery", SUB), ("sql_cte", CTE)):
    op(name, text)(lambda t, text=text: ops.sql(t.spark, t.dir, text))
op("sql_views", "SELECT n_regionkey, round(sum(1.0 / (1 + n_nationkey)), 6) AS x FROM nation GROUP BY n_regionkey")(lambda t: ops.sql(t.spark, t.dir, "SELECT n_regionkey, round(sum(agree_norm(1, 1, 1 + n_nationkey, 1)), 6) AS x FROM nation GROUP BY n_regionkey"))
op("hash_sample", f"SELECT c_custkey FROM customer WHERE (('0x' || substr(md5('{SEED}|sample|' || c_custkey), 1, 12))::BIGINT + 0.5) / 281474976710656.0 < 0.3")(lambda t: ops.hash_sample(t.customer, "c_custkey", 0.3, SEED).select("c_custkey"))
op("window_tumbling", "SELECT date_trunc('hour', ts) AS start, count(*) AS n FROM events GROUP BY 1")(lambda t: t.events.groupBy(F.window("ts", "1 hour").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n"))
op("window_sliding", "SELECT date_trunc('hour', ts) - o * INTERVAL 1 HOUR AS start, count(*) AS n FROM events, (SELECT unnest([0, 1]) o) GROUP BY 1")(lambda t: t.events.groupBy(F.window("ts", "2 hours", "1 hour").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n"))
op("window_session", "WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END b FROM events), s AS (SELECT user_id, ts, sum(b) OVER (PARTITION BY user_id ORDER BY ts) k FROM g) SELECT user_id, min(ts) AS start, count(*) AS n FROM s GROUP BY user_id, k")(lambda t: t.events.groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n"))
