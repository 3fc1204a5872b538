"""Rank-and-fill baselines: order fragments by a score and take them while the cap allows."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from planreuse.graph import Graph
from planreuse.tables import commit

RANKINGS = ("frequency", "peak_gain", "total_gain", "gain_density")


def scores(g: Graph, by: str) -> DataFrame:
    """(frag_id, foot, score): jobs with the fragment, its best gain in one job, its total gain, or that per footprint. Clashes are ignored."""
    one = {"frequency": F.count_distinct("job_id").cast("double"), "peak_gain": F.max("gain").cast("double"), "total_gain": F.sum("gain").cast("double"), "gain_density": F.sum("gain").cast("double")}[by]
    s = g.links.groupBy("frag_id").agg(one.alias("s"))
    return g.fragments.select("frag_id", "foot").join(s, "frag_id").select("frag_id", "foot", (F.col("s") / F.col("foot") if by == "gain_density" else F.col("s")).alias("score"))


def prefix_sums(ranked: DataFrame, score: str = "score", parts: int | None = None) -> DataFrame:
    """Adds upto: the footprint of a fragment and all before it in order of falling score, then id.

    Range-partitioned: partition totals are summed first, then each partition runs
    its own window, so no task holds all fragments.
    """
    order = [F.desc(score), F.col("frag_id")]
    dealt = ranked.repartitionByRange(parts, *order) if parts else ranked.repartitionByRange(*order)
    dealt = dealt.withColumn("part", F.spark_partition_id())
    dealt = commit(dealt)
    totals = dealt.groupBy("part").agg(F.sum("foot").alias("t"))
    before = totals.select("part", (F.sum("t").over(Window.orderBy("part")) - F.col("t")).alias("before"))  # one row per partition
    w = Window.partitionBy("part").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    return dealt.join(F.broadcast(before), "part").withColumn("upto", F.sum("foot").over(w) + F.col("before")).drop("part", "before")


def rank_fill(g: Graph, by: str, cap: int, fill: str = "prefix_within") -> DataFrame:
    """(frag_id) taken. prefix_within stops before the fragment that would exceed the cap, prefix_cross after it, skip passes over what does not fit and goes on."""
    ranked = scores(g, by)
    if fill == "skip":
        return _skip_fill(ranked, cap)
    upto = prefix_sums(ranked)
    limit = F.col("upto") <= cap if fill == "prefix_within" else F.col("upto") - F.col("foot") <= cap
    return upto.where(limit).select("frag_id")


def _skip_fill(ranked: DataFrame, cap: int) -> DataFrame:
    """A fold, but not over every fragment: what fits as a prefix is taken at once, and only fragments that fit the rest go on."""
    taken = None
    left = ranked
    while True:
        upto = prefix_sums(left.where(F.col("foot") <= cap))
        now = upto.where(F.col("upto") <= cap)
        n, used, last = now.agg(F.count(F.lit(1)), F.coalesce(F.sum("foot"), F.lit(0)), F.min(F.struct("score", (-F.col("frag_id")).alias("i")))).first()
        if not n:
            return taken if taken is not None else ranked.where("false").select("frag_id")
        taken = now.select("frag_id") if taken is None else taken.unionByName(now.select("frag_id"))
        cap -= int(used)
        after = (F.col("score") < last["score"]) | ((F.col("score") == last["score"]) & (F.col("frag_id") > -last["i"]))
        left = upto.where(after).drop("upto")


def rank_fill_sql(by: str, cap: str) -> str:
    """Common table expressions `ranked` and `pick` for the prefix_within fill."""
    s = {"frequency": "count(DISTINCT job_id)::DOUBLE", "peak_gain": "max(gain)::DOUBLE", "total_gain": "sum(gain)::DOUBLE", "gain_density": "sum(gain)::DOUBLE / min(foot)"}[by]
    return f"""ranked AS (SELECT l.frag_id, min(foot) AS foot, {s} AS score FROM links l JOIN fragments f ON f.frag_id = l.frag_id GROUP BY 1),
pick AS (SELECT frag_id FROM (SELECT frag_id, sum(foot) OVER (ORDER BY score DESC, frag_id ROWS UNBOUNDED PRECEDING) AS upto FROM ranked) WHERE upto <= {cap})"""
