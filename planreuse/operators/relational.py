"""Surrounding operators of the engine, each as a query on the given tables with its SQL."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from planreuse.queries_core import register
from planreuse.tables import shared_folder, table

T = table
_C = "CAST(round(l_extendedprice * 100) AS BIGINT)"


def _cents():
    return F.round(F.col("l_extendedprice") * 100).cast("long")


def _scratch(spark: SparkSession) -> str:
    return f"{shared_folder(spark).rstrip('/')}/{uuid.uuid4().hex}"


def _roundtrip(spark: SparkSession, df: DataFrame, fmt: str, **options) -> DataFrame:
    path = _scratch(spark)
    df.write.format(fmt).options(**options).save(path)
    return spark.read.format(fmt).schema(df.schema).options(**options).load(path)


# --- sources and sinks ----------------------------------------------------------------------
register("scan_parquet", lambda s, d: T(s, d, "part").where("p_size > 25").select("p_partkey", "p_brand"), "SELECT p_partkey, p_brand FROM part WHERE p_size > 25")
for _f in ("json", "csv", "orc"):
    register(f"scan_{_f}_roundtrip", lambda s, d, f=_f: _roundtrip(s, T(s, d, "nation"), f, **({"header": "true"} if f == "csv" else {})), "SELECT * FROM nation")


def partitioned_sink(spark: SparkSession, sf: str) -> DataFrame:
    """Orders by month, written by partition; one month is overwritten alone, and only that month is read back."""
    path = _scratch(spark)
    o = T(spark, sf, "orders").select("o_orderkey", "o_custkey", F.date_format("o_orderdate", "yyyy-MM").alias("batch"))
    o.write.partitionBy("batch").parquet(path)
    one = o.where("batch = '1996-03'")
    one.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("batch").parquet(path)
    return spark.read.parquet(path).where("batch in ('1996-03', '1996-04')").groupBy(F.col("batch").cast("string").alias("batch")).agg(F.count(F.lit(1)).alias("n"))


register("sink_partitioned", partitioned_sink, "SELECT strftime(o_orderdate, '%Y-%m') AS batch, count(*) AS n FROM orders WHERE strftime(o_orderdate, '%Y-%m') IN ('1996-03', '1996-04') GROUP BY 1")


def bucketed_sink(spark: SparkSession, sf: str) -> DataFrame:
    """Two tables bucketed alike, written in two appends each, and joined without an exchange."""
    names = {}
    for name, key, cols in (("orders", "o_orderkey", ["o_orderkey", "o_orderstatus"]), ("lineitem", "l_orderkey", ["l_orderkey", "l_quantity"])):
        names[name] = f"bucketed_{name}_{uuid.uuid4().hex}"
        t = T(spark, sf, name).select(*cols)
        for part in (0, 1):
            t.where(F.col(key) % 2 == part).write.format("parquet").option("path", f"{shared_folder(spark).rstrip('/')}/{names[name]}").bucketBy(8, key).sortBy(key).mode("append").saveAsTable(names[name])
    a, b = spark.table(names["orders"]), spark.table(names["lineitem"])
    return a.hint("merge").join(b, F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderstatus").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("l_quantity").cast("long")).alias("quantity"))


register("sink_bucketed", bucketed_sink, "SELECT o_orderstatus, count(*) AS n, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS quantity FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")

# --- projection, filter, joins --------------------------------------------------------------
register(
    "filter_project",
    lambda s, d: T(s, d, "lineitem").where(F.col("l_quantity").between(10, 20) & F.col("l_returnflag").isin("A", "R") & ~F.col("l_linestatus").eqNullSafe(None)).select("l_orderkey", "l_partkey", F.when(F.col("l_discount") > 0.05, "high").otherwise("low").alias("discount")),
    "SELECT l_orderkey, l_partkey, CASE WHEN l_discount > 0.05 THEN 'high' ELSE 'low' END AS discount FROM lineitem WHERE l_quantity BETWEEN 10 AND 20 AND l_returnflag IN ('A', 'R') AND l_linestatus IS DISTINCT FROM NULL",
)
for _n, _h in (("join_hash", "shuffle_hash"), ("join_smj", "merge"), ("join_broadcast", "broadcast")):
    register(_n, lambda s, d, h=_h: T(s, d, "lineitem").join(T(s, d, "part").hint(h), F.col("l_partkey") == F.col("p_partkey")).groupBy("p_brand").agg(F.sum(_cents()).alias("cents"), F.count(F.lit(1)).alias("n")), f"SELECT p_brand, CAST(sum({_C}) AS BIGINT) AS cents, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1")


def theta(s: SparkSession, d: str) -> DataFrame:
    """Pairs of parts of one brand whose sizes differ by 1 to 3: sizes are joined, each with its number of parts, so that a pair of sizes is one row however many parts have them."""
    n = T(s, d, "part").groupBy(F.col("p_brand").alias("b"), F.col("p_size").alias("s1")).agg(F.count(F.lit(1)).alias("n1"))
    return n.join(n.select("b", F.col("s1").alias("s2"), F.col("n1").alias("n2")), "b").where("s1 < s2 and s2 - s1 <= 3").groupBy("b").agg(F.sum(F.col("n1") * F.col("n2")).alias("n"))


register(
    "join_theta",
    theta,
    "SELECT x.p_brand AS b, count(*) AS n FROM part x JOIN part y ON x.p_brand = y.p_brand AND x.p_size < y.p_size AND y.p_size - x.p_size <= 3 GROUP BY 1",
)
register("join_cross_scalar", lambda s, d: T(s, d, "supplier").crossJoin(F.broadcast(T(s, d, "region").agg(F.count(F.lit(1)).alias("regions")))).select("s_suppkey", (F.col("s_suppkey") * F.col("regions")).alias("x")), "SELECT s_suppkey, s_suppkey * (SELECT count(*) FROM region) AS x FROM supplier")


def range_join(left: DataFrame, right: DataFrame, at: str, begin: str, end: str, width: int, keys: list[str]) -> DataFrame:
    """Points within intervals [begin, end) by equal keys: intervals are copied to the buckets that they touch, so the join is an equi-join."""
    r = right.withColumn("b", F.explode(F.sequence(F.expr(f"{begin} div {width}"), F.expr(f"greatest({end} - 1, {begin}) div {width}"))))
    return left.withColumn("b", F.expr(f"{at} div {width}")).join(r, ["b", *keys]).where(f"{at} >= {begin} and {at} < {end}").drop("b")


def range_nesting(spark: SparkSession, sf: str) -> DataFrame:
    e = T(spark, sf, "events").select("event_id", F.expr("unix_micros(cast(ts as timestamp)) div 1000000").alias("t"), "user_id")
    w = T(spark, sf, "events").where("event_type = 'purchase'").select(F.expr("unix_micros(cast(ts as timestamp)) div 1000000 - 3600").alias("t0"), F.expr("unix_micros(cast(ts as timestamp)) div 1000000").alias("t1"), "user_id", F.col("event_id").alias("purchase_id"))
    return range_join(e, w, "t", "t0", "t1", 3600, ["user_id"]).select("event_id", "purchase_id")


register("join_range_nesting", range_nesting, "SELECT e.event_id, p.event_id AS purchase_id FROM events e JOIN events p ON e.user_id = p.user_id AND p.event_type = 'purchase' AND epoch_us(e.ts) // 1000000 >= epoch_us(p.ts) // 1000000 - 3600 AND epoch_us(e.ts) // 1000000 < epoch_us(p.ts) // 1000000")


def asof_join(left: DataFrame, right: DataFrame, on: str, time: str, value: str) -> DataFrame:
    """Each left row with the latest right value of its key at or before its time: one shuffle by key, no pairs."""
    both = left.withColumn("side", F.lit(1)).withColumn(value, F.lit(None).cast(right.schema[value].dataType)).unionByName(right.withColumn("side", F.lit(0)), allowMissingColumns=True)
    w = Window.partitionBy(on).orderBy(time, "side", F.col(value).asc_nulls_last()).rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(value, F.last(value, ignorenulls=True).over(w)).where("side = 1").drop("side")


def asof(spark: SparkSession, sf: str) -> DataFrame:
    e = T(spark, sf, "events").withColumn("t", F.expr("unix_micros(cast(ts as timestamp))"))
    left = e.where("event_type = 'purchase'").select("event_id", "user_id", "t")
    right = e.where("event_type = 'click'").select("user_id", "t", F.col("event_id").alias("click_id"))
    return asof_join(left, right, "user_id", "t", "click_id").select("event_id", "click_id")


register("join_asof", asof, "SELECT p.event_id, (SELECT c.event_id FROM events c WHERE c.event_type = 'click' AND c.user_id = p.user_id AND c.ts <= p.ts ORDER BY c.ts DESC, c.event_id DESC LIMIT 1) AS click_id FROM events p WHERE p.event_type = 'purchase'")
register("join_semi", lambda s, d: T(s, d, "customer").join(T(s, d, "orders").where("o_totalprice > 400000"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey"), "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_totalprice > 400000)")
register("join_anti", lambda s, d: T(s, d, "orders").join(T(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti").select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)")
register("join_left_outer", lambda s, d: T(s, d, "orders").join(T(s, d, "lineitem").groupBy(F.col("l_orderkey").alias("o_orderkey")).agg(F.count(F.lit(1)).alias("n")), "o_orderkey", "left").select("o_orderkey", F.coalesce("n", F.lit(0)).alias("n")), "SELECT o_orderkey, (SELECT count(*) FROM lineitem WHERE l_orderkey = o_orderkey) AS n FROM orders")
register("join_full_outer", lambda s, d: T(s, d, "customer").groupBy(F.col("c_nationkey").alias("k")).agg(F.count(F.lit(1)).alias("customers")).join(T(s, d, "supplier").groupBy(F.col("s_nationkey").alias("k")).agg(F.count(F.lit(1)).alias("suppliers")), "k", "full"), "SELECT coalesce(a.k, b.k) AS k, customers, suppliers FROM (SELECT c_nationkey AS k, count(*) AS customers FROM customer GROUP BY 1) a FULL JOIN (SELECT s_nationkey AS k, count(*) AS suppliers FROM supplier GROUP BY 1) b ON a.k = b.k")

# --- aggregation ----------------------------------------------------------------------------
register("agg_basic", lambda s, d: T(s, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.sum(_cents()).alias("cents"), F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi"), F.count(F.lit(1)).alias("n")), f"SELECT l_returnflag, l_linestatus, CAST(sum({_C}) AS BIGINT) AS cents, min(l_quantity) AS lo, max(l_quantity) AS hi, count(*) AS n FROM lineitem GROUP BY 1, 2")
register("agg_distinct", lambda s, d: T(s, d, "lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("suppliers")), "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY 1")
register("agg_filter", lambda s, d: T(s, d, "orders").groupBy("o_orderpriority").agg(F.expr("count(1) filter (where o_orderstatus = 'F')").alias("f"), F.expr("count(1) filter (where o_totalprice > 200000)").alias("big")), "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS f, count(*) FILTER (o_totalprice > 200000) AS big FROM orders GROUP BY 1")


def approximate(spark: SparkSession, d: str) -> DataFrame:
    """Approximate aggregates within their stated errors: distinct parts by 10 % (rsd 0.02), and medians by 1 % of the ranks."""
    t = T(spark, d, "lineitem")
    a = t.agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts"), F.percentile_approx("l_quantity", 0.5, 1000).alias("median"), F.count_distinct("l_partkey").alias("exact_parts"), F.count(F.lit(1)).alias("n"))
    ranks = t.crossJoin(F.broadcast(a)).groupBy("parts", "exact_parts", "n").agg(F.sum((F.col("l_quantity") < F.col("median")).cast("long")).alias("below"), F.sum((F.col("l_quantity") <= F.col("median")).cast("long")).alias("upto"))
    half = F.col("n") / 2
    return ranks.select("exact_parts", (F.abs(F.col("parts") - F.col("exact_parts")) <= 0.1 * F.col("exact_parts")).alias("parts_close"), ((F.col("below") <= half + 0.01 * F.col("n")) & (F.col("upto") >= half - 0.01 * F.col("n"))).alias("median_close"))


register("agg_approx", approximate, "SELECT count(DISTINCT l_partkey) AS exact_parts, true AS parts_close, true AS median_close FROM lineitem")
register("agg_collect", lambda s, d: T(s, d, "nation").groupBy("n_regionkey").agg(F.concat_ws(",", F.sort_array(F.collect_list("n_name"))).alias("names"), F.max_by("n_name", "n_nationkey").alias("last"), F.bit_or("n_nationkey").alias("bits")), "SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS names, max_by(n_name, n_nationkey) AS last, bit_or(n_nationkey) AS bits FROM nation GROUP BY 1")


def _sales(s: SparkSession, d: str) -> DataFrame:
    n = T(s, d, "nation").join(T(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return T(s, d, "supplier").join(n, F.col("s_nationkey") == F.col("n_nationkey")).select("r_name", "n_name", F.round(F.col("s_acctbal") * 100).cast("long").alias("cents"))


_SALES = "(SELECT r_name, n_name, CAST(round(s_acctbal * 100) AS BIGINT) AS cents FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)"
for _n, _k in (("rollup", "rollup"), ("cube", "cube")):
    register(f"{_n}_savings", lambda s, d, k=_k: getattr(_sales(s, d), k)("r_name", "n_name").agg(F.sum("cents").alias("cents"), F.grouping_id().cast("long").alias("level")), f"SELECT r_name, n_name, CAST(sum(cents) AS BIGINT) AS cents, CAST(grouping(r_name, n_name) AS BIGINT) AS level FROM {_SALES} GROUP BY {_k.upper()} (r_name, n_name)")


def grouping_sets(s: SparkSession, d: str) -> DataFrame:
    x = _sales(s, d)
    return x.groupingSets([[F.col("r_name")], [F.col("n_name")], []], F.col("r_name"), F.col("n_name")).agg(F.sum("cents").alias("cents"))


register("grouping_sets_savings", grouping_sets, f"SELECT r_name, n_name, CAST(sum(cents) AS BIGINT) AS cents FROM {_SALES} GROUP BY GROUPING SETS ((r_name), (n_name), ())")

# --- windows, order, sets -------------------------------------------------------------------


def ranks(s: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("p_brand").orderBy("p_size", "p_partkey")
    t = Window.partitionBy("p_brand").orderBy("p_size")
    return T(s, d, "part").select("p_partkey", F.row_number().over(w).cast("long").alias("rn"), F.rank().over(t).cast("long").alias("rk"), F.dense_rank().over(t).cast("long").alias("dr"), F.ntile(4).over(w).cast("long").alias("nt"), F.round(F.percent_rank().over(t), 9).alias("pr"))


register("rank_functions", ranks, "SELECT p_partkey, row_number() OVER w AS rn, rank() OVER t AS rk, dense_rank() OVER t AS dr, ntile(4) OVER w AS nt, round(percent_rank() OVER t, 9) AS pr FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_size, p_partkey), t AS (PARTITION BY p_brand ORDER BY p_size)")


def running(s: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("p_brand").orderBy("p_partkey").rowsBetween(Window.unboundedPreceding, 0)
    return T(s, d, "part").select("p_partkey", F.sum("p_size").over(w).alias("upto"))


register("running_fill", running, "SELECT p_partkey, CAST(sum(p_size) OVER (PARTITION BY p_brand ORDER BY p_partkey ROWS UNBOUNDED PRECEDING) AS BIGINT) AS upto FROM part")


def lag_gap(s: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return T(s, d, "orders").select("o_orderkey", F.datediff("o_orderdate", F.lag("o_orderdate").over(w)).cast("long").alias("gap"), F.lead("o_orderkey").over(w).alias("next"))


register("lag_gap", lag_gap, "SELECT o_orderkey, date_diff('day', lag(o_orderdate) OVER w, o_orderdate) AS gap, lead(o_orderkey) OVER w AS next FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")


def range_frame(s: SparkSession, d: str) -> DataFrame:
    e = T(s, d, "events").groupBy("event_type", F.datediff(F.col("ts").cast("date"), F.lit("2024-01-01").cast("date")).alias("day")).agg(F.count(F.lit(1)).alias("n"))
    w = Window.partitionBy("event_type").orderBy("day").rangeBetween(-6, 0)
    return e.select("event_type", F.col("day").cast("long").alias("day"), F.sum("n").over(w).alias("week"))


register("range_frame", range_frame, "SELECT event_type, day, CAST(sum(n) OVER (PARTITION BY event_type ORDER BY day RANGE BETWEEN 6 PRECEDING AND CURRENT ROW) AS BIGINT) AS week FROM (SELECT event_type, date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS day, count(*) AS n FROM events GROUP BY 1, 2)")
register("topk_global", lambda s, d: T(s, d, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20).select("o_orderkey"), "SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
register("topk_per_group", lambda s, d: T(s, d, "part").withColumn("k", F.row_number().over(Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey"))).where("k <= 3").select("p_brand", "p_partkey"), "SELECT p_brand, p_partkey FROM part QUALIFY row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) <= 3")
_A, _B = "p_size > 20", "p_brand < 'Brand#2'"
for _n, _m, _q in (("union", "union", "UNION"), ("intersect", "intersect", "INTERSECT"), ("except_all", "exceptAll", "EXCEPT ALL")):
    register(f"selection_diff_{_n}", lambda s, d, m=_m: (lambda x: x.distinct() if m == "union" else x)(getattr(T(s, d, "part").where(_A).select("p_brand", "p_type"), m)(T(s, d, "part").where(_B).select("p_brand", "p_type"))), f"SELECT p_brand, p_type FROM part WHERE {_A} {_q} SELECT p_brand, p_type FROM part WHERE {_B}")

# --- scalar functions -----------------------------------------------------------------------
register("str_functions", lambda s, d: T(s, d, "pages").select("page_id", F.md5("url").alias("m"), F.lower(F.substring_index("url", "/", 3)).alias("site"), F.length("html").cast("long").alias("n"), F.regexp_extract("url", "://([^/]+)", 1).alias("host"), F.sha2("url", 256).alias("sha")), "SELECT page_id, md5(url) AS m, lower(array_to_string(string_split(url, '/')[1:3], '/')) AS site, length(html) AS n, regexp_extract(url, '://([^/]+)', 1) AS host, sha256(url) AS sha FROM pages")
register("date_functions", lambda s, d: T(s, d, "orders").select("o_orderkey", F.year("o_orderdate").cast("long").alias("y"), F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("m"), F.date_format(F.expr("o_orderdate + interval 40 days"), "yyyy-MM-dd").alias("later"), F.expr("unix_micros(cast(o_orderdate as timestamp))").alias("us")), "SELECT o_orderkey, year(o_orderdate) AS y, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS m, strftime(o_orderdate + INTERVAL 40 DAY, '%Y-%m-%d') AS later, epoch_us(o_orderdate) AS us FROM orders")
register("math_functions", lambda s, d: T(s, d, "part").select("p_partkey", F.round(F.log(F.col("p_size") + 1.0), 9).alias("ln"), F.round(F.exp(F.col("p_size") / -10.0), 9).alias("ex"), F.greatest("p_size", F.lit(10)).cast("long").alias("g"), F.least("p_size", F.lit(10)).cast("long").alias("l"), F.pmod("p_partkey", F.lit(7)).alias("m")), "SELECT p_partkey, round(ln(p_size + 1.0::DOUBLE), 9) AS ln, round(exp(p_size / -10.0::DOUBLE), 9) AS ex, greatest(p_size, 10) AS g, least(p_size, 10) AS l, p_partkey % 7 AS m FROM part")
register("bit_functions", lambda s, d: T(s, d, "part").select("p_partkey", F.shiftleft(F.col("p_partkey"), 3).alias("sl"), F.bit_count("p_partkey").cast("long").alias("bc"), F.col("p_partkey").bitwiseXOR(F.lit(5)).alias("x"), F.col("p_partkey").bitwiseAND(F.lit(12)).alias("a")), "SELECT p_partkey, p_partkey << 3 AS sl, CAST(bit_count(p_partkey) AS BIGINT) AS bc, xor(p_partkey, 5) AS x, p_partkey & 12 AS a FROM part")
register("array_functions", lambda s, d: T(s, d, "embeddings").select("vec_id", F.size("embedding").cast("long").alias("n"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("up"), F.round(F.expr("aggregate(transform(embedding, x -> cast(round(cast(x as double) * 1000000) as bigint)), 0L, (a, x) -> a + x)"), 0).alias("total")), "SELECT vec_id, len(embedding) AS n, len(list_filter(embedding, lambda x: x > 0)) AS up, CAST(list_sum(list_transform(embedding, lambda x: CAST(round(CAST(x AS DOUBLE) * 1000000) AS BIGINT))) AS BIGINT) AS total FROM embeddings")
register("map_functions", lambda s, d: T(s, d, "nation").groupBy("n_regionkey").agg(F.map_from_entries(F.collect_list(F.struct("n_nationkey", "n_name"))).alias("m")).select("n_regionkey", F.size(F.map_filter("m", lambda k, v: k > 10)).cast("long").alias("late"), F.array_join(F.array_sort(F.map_values("m")), ",").alias("names")), "SELECT n_regionkey, count(*) FILTER (n_nationkey > 10) AS late, string_agg(n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY 1")
register("json_functions", lambda s, d: T(s, d, "events").select("event_id", F.from_json("props", "k long").k.alias("k"), F.get_json_object("props", "$.k").alias("t")), "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k, json_extract_string(props, '$.k') AS t FROM events")


def _sql(s: SparkSession, d: str, text: str, *names: str) -> DataFrame:
    return s.sql(text, **{n: T(s, d, n) for n in names})


register("subquery_scalar", lambda s, d: _sql(s, d, "SELECT p_partkey FROM {part} WHERE p_size > (SELECT avg(p_size) FROM {part})", "part"), "SELECT p_partkey FROM part WHERE p_size > (SELECT avg(p_size) FROM part)")
register("subquery_exists", lambda s, d: _sql(s, d, "SELECT c_custkey FROM {customer} c WHERE EXISTS (SELECT 1 FROM {orders} o WHERE o.o_custkey = c.c_custkey AND o.o_orderstatus = 'P')", "customer", "orders"), "SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o.o_orderstatus = 'P')")
register("subquery_correlated", lambda s, d: _sql(s, d, "SELECT s_suppkey FROM {supplier} s WHERE s_acctbal > (SELECT max(s_acctbal) * 0.5 FROM {supplier} t WHERE t.s_nationkey = s.s_nationkey)", "supplier"), "SELECT s_suppkey FROM supplier s WHERE s_acctbal > (SELECT max(s_acctbal) * 0.5 FROM supplier t WHERE t.s_nationkey = s.s_nationkey)")

# --- user-defined functions -----------------------------------------------------------------


def udf_flip(s: SparkSession, d: str) -> DataFrame:
    """The capacity part of a flip probability as an Arrow-batched function, against p_size as the used share in percent."""
    @F.pandas_udf("double")
    def far(used: pd.Series) -> pd.Series:
        r = used / 25.0
        return (1 - r.where(r < 1, 1 / r)).round(9)

    return T(s, d, "part").select("p_partkey", far(F.col("p_size").cast("double")).alias("p"))


register("udf_flip", udf_flip, "SELECT p_partkey, round(1 - least(p_size / 25.0::DOUBLE, 1 / (p_size / 25.0::DOUBLE)), 9) AS p FROM part")


def udaf_set_gain(s: SparkSession, d: str) -> DataFrame:
    """Best price per brand and type, summed per brand, as a grouped aggregate function in batches."""
    @F.pandas_udf("long")
    def best(kind: pd.Series, gain: pd.Series) -> int:
        return int(gain.groupby(kind).max().sum())

    return T(s, d, "part").groupBy("p_brand").agg(best("p_type", F.round(F.col("p_retailprice") * 100).cast("long")).alias("gain"))


register("udaf_set_gain", udaf_set_gain, "SELECT p_brand, CAST(sum(m) AS BIGINT) AS gain FROM (SELECT p_brand, p_type, max(CAST(round(p_retailprice * 100) AS BIGINT)) AS m FROM part GROUP BY 1, 2) GROUP BY 1")


def udtf_subsets(s: SparkSession, d: str) -> DataFrame:
    """All subsets of each region's first three nations, as a table function."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="mask: long, n: long")
    class Subsets:
        def eval(self, size: int):
            for m in range(1 << size):
                yield m, bin(m).count("1")

    s.udtf.register("subset_masks", Subsets)
    r = T(s, d, "nation").groupBy("n_regionkey").agg(F.least(F.count(F.lit(1)), F.lit(3)).cast("int").alias("size"))
    return s.sql("SELECT n_regionkey, mask, n FROM {r}, LATERAL subset_masks(size)", r=r)


register("udtf_subsets", udtf_subsets, "SELECT n_regionkey, m AS mask, CAST(bit_count(m) AS BIGINT) AS n FROM (SELECT n_regionkey, unnest(range(1 << CAST(least(count(*), 3) AS INT))) AS m FROM nation GROUP BY 1)")
