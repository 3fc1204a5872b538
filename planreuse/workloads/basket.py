"""Jobs that are baskets of parts: a carrier of the reuse problem at any scale, in relational form.

A job is an order (or a customer), a fragment a part that two jobs or more have.
The gain is the rounded price of the part in the job less its size, the
footprint is the size. Parts of one brand clash within a job (an equivalence);
with clash='type', parts of one type whose sizes differ by 2 at most (not one).
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from planreuse.graph import Graph, repeated_only, saved, with_bounds
from planreuse.tables import commit, table
from planreuse.workloads.synth import SynthConfig


def occurrences(spark: SparkSession, sf_dir: str, grain: str = "order") -> DataFrame:
    """(job_id, frag_id, cents, n_occ), one row per job and part."""
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", F.col("l_partkey").alias("frag_id"), F.round(F.col("l_extendedprice") * 100).cast("long").alias("cents"))
    if grain == "order":
        lines = lines.withColumnRenamed("l_orderkey", "job_id")
    else:
        lines = lines.join(table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), F.col("o_custkey").alias("job_id")), "l_orderkey")
    return lines.groupBy("job_id", "frag_id").agg(F.sum("cents").alias("cents"), F.count(F.lit(1)).alias("n_occ"))


def job_table(spark: SparkSession, sf_dir: str, costs: DataFrame, grain: str = "order") -> DataFrame:
    """(job_id, user_id, unit_id, weight, cost): the user is the customer, the unit its region; the weight is a made-up frequency."""
    nations = table(spark, sf_dir, "nation").select("n_nationkey", F.col("n_regionkey").alias("unit_id"))
    customers = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("user_id"), F.col("c_nationkey").alias("n_nationkey")).join(F.broadcast(nations), "n_nationkey")
    if grain == "order":
        own = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("job_id"), F.col("o_custkey").alias("user_id")).join(customers, "user_id")
    else:
        own = customers.withColumn("job_id", F.col("user_id"))
    return own.join(costs, "job_id").select("job_id", "user_id", "unit_id", (1 + F.pmod("job_id", F.lit(3))).cast("long").alias("weight"), "cost")


def basket_graph(spark: SparkSession, sf_dir: str, grain: str = "order", clash: str = "brand", unit: int | None = None, hold: bool = False, access: str = "scan") -> Graph:
    """access: how a stored fragment is read (graph.saved). hold: links are laid out once, for uses that read the graph again and again."""
    parts = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("frag_id"), F.col("p_size").cast("long").alias("foot"), "p_brand", "p_type")
    occ = occurrences(spark, sf_dir, grain)
    jobs = job_table(spark, sf_dir, occ.groupBy("job_id").agg(F.floor((F.sum("cents") + 50) / 100).cast("long").alias("cost")), grain)
    if unit is not None:
        jobs = jobs.where(F.col("unit_id") == unit)
        occ = occ.join(jobs.select("job_id"), "job_id", "left_semi")
    gain = saved(F.expr("(cents + 50) div 100"), F.col("foot"), access)
    links = repeated_only(occ).join(parts, "frag_id").withColumn("gain", gain).where("gain >= 1")
    if hold:
        links = commit(links.select("job_id", "frag_id", "gain", "foot", "p_brand", "p_type"))
        jobs = commit(jobs)
    own = links.select("job_id", "frag_id", "gain", F.col("p_brand").alias("clash_class") if clash == "brand" else F.lit(None).cast("string").alias("clash_class"))
    a = links.select("job_id", F.col("frag_id").alias("lo"), F.col("p_brand").alias("b1"), F.col("p_type").alias("t1"), F.col("foot").alias("f1"))
    b = links.select("job_id", F.col("frag_id").alias("hi"), F.col("p_brand").alias("b2"), F.col("p_type").alias("t2"), F.col("foot").alias("f2"))
    meets = F.expr("b1 = b2") if clash == "brand" else F.expr("t1 = t2 and abs(f1 - f2) <= 2")
    clashes = a.join(b, "job_id").where(F.col("lo") < F.col("hi")).where(meets).select("job_id", "lo", "hi")
    bounds = with_bounds(parts.select("frag_id", "foot"), own)
    return Graph(jobs, commit(bounds) if hold else bounds, own, clashes)


def basket_sql(grain: str = "order", clash: str = "brand", unit: int | None = None, access: str = "scan") -> str:
    """The same graph as DuckDB common table expressions: occ, jobs, links, fragments, clashes."""
    job = "l_orderkey" if grain == "order" else "o_custkey"
    source = "lineitem" if grain == "order" else "lineitem JOIN orders ON l_orderkey = o_orderkey"
    own = "orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey" if grain == "order" else "customer JOIN nation ON c_nationkey = n_nationkey"
    key = "o_orderkey" if grain == "order" else "c_custkey"
    only = "" if unit is None else f" WHERE n_regionkey = {unit}"
    meets = "a.p_brand = b.p_brand" if clash == "brand" else "a.p_type = b.p_type AND abs(a.foot - b.foot) <= 2"
    cls = "p_brand" if clash == "brand" else "CAST(NULL AS VARCHAR)"
    net = f"(cents + 50) // 100 - p_size{'' if access == 'scan' else ' * 2'}"
    return f"""
all_occ AS (SELECT {job} AS job_id, l_partkey AS frag_id, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS cents, count(*) AS n_occ FROM {source} GROUP BY 1, 2),
jobs AS (SELECT {key} AS job_id, c_custkey AS user_id, n_regionkey AS unit_id, CAST(1 + {key} % 3 AS BIGINT) AS weight, c.cost
         FROM {own} JOIN (SELECT job_id, CAST((sum(cents) + 50) // 100 AS BIGINT) AS cost FROM all_occ GROUP BY 1) c ON c.job_id = {key}{only}),
occ AS (SELECT * FROM all_occ WHERE job_id IN (SELECT job_id FROM jobs)),
linked AS (SELECT job_id, frag_id, {net} AS gain, p_size AS foot, p_brand, p_type, n_occ FROM occ JOIN part ON frag_id = p_partkey
           WHERE frag_id IN (SELECT frag_id FROM occ GROUP BY 1 HAVING count(*) > 1) AND {net} >= 1),
links AS MATERIALIZED (SELECT job_id, frag_id, CAST(gain AS BIGINT) AS gain, {cls} AS clash_class FROM linked),
fragments AS MATERIALIZED (SELECT frag_id, CAST(min(foot) AS BIGINT) AS foot, CAST(sum(gain) AS BIGINT) AS best, count(*) AS n_jobs FROM linked GROUP BY 1),
clashes AS MATERIALIZED (SELECT a.job_id, a.frag_id AS lo, b.frag_id AS hi FROM linked a JOIN linked b ON a.job_id = b.job_id AND a.frag_id < b.frag_id AND {meets})"""


def top_lines(spark: SparkSession, sf_dir: str, n: int = 25) -> DataFrame:
    """(rank, frag_id, size, brand, customer, first, quantity): who bought the n parts of most lines, a row per part and customer, with the first order and the largest quantity. All lines are read; the few rows left are laid out once."""
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", F.col("l_partkey").alias("frag_id"), "l_quantity")
    top = lines.groupBy("frag_id").agg(F.count(F.lit(1)).alias("n")).join(table(spark, sf_dir, "part").withColumnRenamed("p_partkey", "frag_id"), "frag_id").orderBy(F.desc("n"), "frag_id").limit(n)
    ranked = top.select("frag_id", F.row_number().over(Window.orderBy(F.desc("n"), "frag_id")).alias("rank"), F.col("p_size").alias("size"), F.regexp_extract("p_brand", r"(\d+)$", 1).cast("int").alias("brand"))
    own = lines.join(F.broadcast(ranked), "frag_id")
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), F.col("o_custkey").alias("customer"))
    return commit(orders.join(F.broadcast(own), "l_orderkey").groupBy("rank", "frag_id", "size", "brand", "customer").agg(F.min("l_orderkey").alias("first"), F.max("l_quantity").alias("quantity")))


def small_graph(lines: DataFrame, c: SynthConfig = SynthConfig()) -> Graph:
    """An instance of a configuration's size out of top_lines: the c.n_fragments parts of most lines; customers dealt into c.n_jobs jobs; each part is relevant to the c.relevant jobs that ordered it first. Gains follow the quantity, costs the size, and parts clash whose brand numbers are near, as near as the clash probability asks for among 25 brands."""
    near = round((25 * c.clash_prob - 1) / 2)
    own = lines.where(F.col("rank") <= c.n_fragments).groupBy("frag_id", "size", "brand", F.pmod("customer", F.lit(c.n_jobs)).cast("long").alias("job_id")).agg(F.min("first").alias("first"), F.max("quantity").alias("quantity"))
    own = own.withColumn("k", F.row_number().over(Window.partitionBy("frag_id").orderBy("first", "job_id"))).where(F.col("k") <= c.relevant)
    scaled = lambda x, top: F.least(F.lit(top), F.greatest(F.lit(1), 1 + F.floor((F.col(x) - 1) * top / 50))).cast("long")  # noqa: E731  quantities and sizes are 1..50
    own = commit(own.select("job_id", "frag_id", "brand", scaled("quantity", c.gain_max).alias("gain"), scaled("size", c.cost_max).alias("foot")))
    links = own.select("job_id", "frag_id", "gain", F.lit(None).cast("string").alias("clash_class"))
    a, b = (own.select("job_id", F.col("frag_id").alias(x), F.col("brand").alias(f"{x}_brand")) for x in ("lo", "hi"))
    clashes = a.join(b, "job_id").where(f"lo < hi and abs(lo_brand - hi_brand) <= {near}").select("job_id", "lo", "hi")
    jobs = own.groupBy("job_id").agg(F.sum("gain").alias("cost")).select("job_id", F.col("job_id").alias("user_id"), F.lit(0).alias("unit_id"), F.lit(1).cast("long").alias("weight"), "cost")
    return Graph(jobs, with_bounds(own.select("frag_id", "foot").distinct(), links), links, clashes)
