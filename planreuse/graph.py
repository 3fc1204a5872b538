"""The bipartite graph of jobs and fragments, as four DataFrames.

jobs       job_id, user_id, unit_id, weight, cost
fragments  frag_id, foot, best (sum of its links' gains), n_jobs
links      job_id, frag_id, gain, clash_class (null unless clashes are an equivalence)
clashes    job_id, lo, hi  with lo < hi: the two are never used together in that job
Costs and gains are integers, so that sums do not depend on their order.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Graph:
    jobs: DataFrame
    fragments: DataFrame
    links: DataFrame
    clashes: DataFrame


def with_bounds(fragments: DataFrame, links: DataFrame) -> DataFrame:
    """Static bounds: a fragment's best case is being used by all its jobs."""
    best = links.groupBy("frag_id").agg(F.sum("gain").alias("best"), F.count(F.lit(1)).alias("n_jobs"))
    return fragments.join(best, "frag_id").select("frag_id", "foot", "best", "n_jobs")


def validate(g: Graph) -> DataFrame:
    """One row of violation counts; all must be 0."""
    dup = g.links.groupBy("job_id", "frag_id").count().where("count > 1").agg(F.count(F.lit(1)).alias("repeated_links"))
    bad = g.links.agg(F.coalesce(F.sum((F.col("gain") < 1).cast("long")), F.lit(0)).alias("gains_below_1"))
    loose = g.links.join(g.fragments, "frag_id", "left_anti").agg(F.count(F.lit(1)).alias("unknown_fragments"))
    order = g.clashes.agg(F.coalesce(F.sum((F.col("lo") >= F.col("hi")).cast("long")), F.lit(0)).alias("unordered_clashes"))
    return dup.crossJoin(bad).crossJoin(loose).crossJoin(order)


def repeated_only(nodes: DataFrame, frag: str = "frag_id", job: str = "job_id", by: str = "job") -> DataFrame:
    """Nodes of fragments that appear in two jobs or more (by='job'), or twice at all (by='occurrence')."""
    n = F.count_distinct(job) if by == "job" else F.count(F.lit(1))
    return nodes.join(nodes.groupBy(frag).agg(n.alias("n")).where("n > 1").select(frag), frag, "left_semi")


ACCESS = ("scan", "scan_plus_shuffle")


def saved(work, out, access: str = "scan"):
    """Gain of reading a stored fragment instead of computing it: the work less what reading costs, which is a scan of what is stored, or a scan and an exchange where the reader needs it dealt by a key that the store does not have."""
    if access not in ACCESS:
        raise ValueError(access)
    return (work - out * (1 if access == "scan" else 2)).cast("long")


def fragment_cost(fragments: DataFrame, weights: dict[str, int]) -> DataFrame:
    """Footprint as a linear mix of components, by default storage alone."""
    mix = sum((F.col(c) * w for c, w in weights.items()), F.lit(0).cast("long"))
    return fragments.select("frag_id", mix.cast("long").alias("foot"))


def workload_cost(jobs: DataFrame, choices: DataFrame | None = None, weights: bool = False) -> DataFrame:
    """Total cost without and with the used fragments; optionally jobs count by their frequency."""
    w = F.col("weight") if weights else F.lit(1)
    if choices is None:
        return jobs.agg(F.sum(F.col("cost") * w).alias("total"), F.sum(F.col("cost") * w).alias("after"))
    saved = choices.groupBy("job_id").agg(F.sum("gain").alias("saved"))
    after = F.col("cost") - F.coalesce("saved", F.lit(0))
    return jobs.join(saved, "job_id", "left").agg(F.sum(F.col("cost") * w).alias("total"), F.sum(after * w).alias("after"))
