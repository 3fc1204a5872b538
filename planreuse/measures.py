"""Measures of a selection: gain, savings, coverage, use of the cap, convergence."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from planreuse.graph import Graph
from planreuse.local.bnb import SolveOptions
from planreuse.local.solve import pack_clashes, set_gain, solve_runs


def evaluate(kept: DataFrame, g: Graph, cap: int, solver: str = "window") -> DataFrame:
    """(gain, cap_used, feasible): kept fragments that make each other redundant in a job earn nothing extra."""
    gain = set_gain(g, kept, solver).agg(F.coalesce(F.sum("gain"), F.lit(0)).cast("long").alias("gain"))
    used = g.fragments.join(kept.select("frag_id"), "frag_id", "left_semi").agg(F.coalesce(F.sum("foot"), F.lit(0)).cast("long").alias("cap_used"))
    return gain.crossJoin(used).select("gain", "cap_used", (F.col("cap_used") <= cap).cast("int").alias("feasible"))


def evaluate_caps(ranked: DataFrame, g: Graph, caps: dict[str, int]) -> DataFrame:
    """(cap_name, gain, cap_used) of what a prefix of a ranking keeps at each cap, in one pass over the links. ranked: (frag_id, foot, upto). For clashes that are an equivalence."""
    names = list(caps)
    inside = lambda c: F.col("upto") <= F.lit(caps[c])
    best = g.links.join(ranked.select("frag_id", "upto"), "frag_id").groupBy("job_id", "clash_class").agg(*(F.max(F.when(inside(c), F.col("gain"))).alias(f"g{i}") for i, c in enumerate(names)))
    gain = best.agg(*(F.coalesce(F.sum(f"g{i}"), F.lit(0)).cast("long").alias(f"g{i}") for i in range(len(names))))
    used = ranked.agg(*(F.coalesce(F.sum(F.when(inside(c), F.col("foot"))), F.lit(0)).cast("long").alias(f"u{i}") for i, c in enumerate(names)))
    rows = F.explode(F.array(*(F.struct(F.lit(c).alias("cap_name"), F.col(f"g{i}").alias("gain"), F.col(f"u{i}").alias("cap_used")) for i, c in enumerate(names)))).alias("r")
    return gain.crossJoin(used).select(rows).select("r.*")


def evaluate_rankings(ranked: dict[str, DataFrame], g: Graph, caps: dict[str, int], solver: str, opts: SolveOptions = SolveOptions()) -> dict[tuple[str, str], int]:
    """Gain by ranking and cap of what a prefix of each ranking (frag_id, foot, upto) keeps at each cap, in one pass over the links, for any clashes."""
    keys = [(by, c) for by in ranked for c in caps]
    bits = lambda by: sum((F.when(F.col("upto") <= F.lit(caps[c]), F.lit(1 << r).cast("long")).otherwise(F.lit(0).cast("long")) for r, (x, c) in enumerate(keys) if x == by), F.lit(0).cast("long"))
    each = reduce(DataFrame.union, (ranked[by].select("frag_id", bits(by).alias("runs")) for by in ranked))
    runs = each.groupBy("frag_id").agg(F.bit_or("runs").alias("runs")).where("runs <> 0")
    used = solve_runs(g.links.join(runs, "frag_id").repartition("job_id"), pack_clashes(g.clashes.repartition("job_id")), solver, opts)
    gains = used.agg(*(F.coalesce(F.sum(F.when(F.col("used").bitwiseAND(F.lit(1 << r)) != 0, F.col("gain"))), F.lit(0)).alias(f"g{r}") for r in range(len(keys)))).first()
    return dict(zip(keys, gains, strict=True))


def summary(choices: DataFrame, labels: DataFrame, g: Graph) -> DataFrame:
    """Selected fragments, impacted jobs and users, and savings, in percent."""
    overlapping = g.links.select("job_id").distinct()
    jobs = g.jobs.select("job_id", "user_id", "cost")
    over = overlapping.join(jobs, "job_id").agg(F.count(F.lit(1)).alias("jobs"), F.count_distinct("user_id").alias("users"))
    hit = choices.select("job_id").distinct().join(jobs, "job_id").agg(F.count(F.lit(1)).alias("hit_jobs"), F.count_distinct("user_id").alias("hit_users"))
    total = jobs.agg(F.sum("cost").alias("cost"))
    saved = choices.agg(F.coalesce(F.sum("gain"), F.lit(0)).alias("saved"))
    frags = labels.agg(F.sum(F.col("kept").cast("long")).alias("kept"), F.count(F.lit(1)).alias("all"))
    row = over.crossJoin(hit).crossJoin(total).crossJoin(saved).crossJoin(frags)
    pct = lambda a, b: F.round(100.0 * F.col(a) / F.col(b), 6)
    return row.select(pct("kept", "all").alias("selected_pct"), pct("hit_jobs", "jobs").alias("jobs_pct"), pct("hit_users", "users").alias("users_pct"), pct("saved", "cost").alias("savings_pct"))


SUMMARY_SQL = """SELECT round(100.0::DOUBLE * (SELECT count(*) FROM {t} WHERE kept) / (SELECT count(*) FROM {t}), 6) AS selected_pct,
round(100.0::DOUBLE * (SELECT count(DISTINCT job_id) FROM {c}) / (SELECT count(DISTINCT job_id) FROM links), 6) AS jobs_pct,
round(100.0::DOUBLE * (SELECT count(DISTINCT user_id) FROM jobs WHERE job_id IN (SELECT job_id FROM {c})) / (SELECT count(DISTINCT user_id) FROM jobs WHERE job_id IN (SELECT job_id FROM links)), 6) AS users_pct,
round(100.0::DOUBLE * (SELECT coalesce(sum(gain), 0) FROM {c}) / (SELECT sum(cost) FROM jobs), 6) AS savings_pct"""


def profile(g: Graph) -> DataFrame:
    """Overlapping jobs and users, fragment occurrences and unique fragments, and their footprint."""
    links = g.links.agg(F.count(F.lit(1)).alias("links"), F.count_distinct("job_id").alias("jobs"))
    users = g.links.select("job_id").distinct().join(g.jobs, "job_id").agg(F.count_distinct("user_id").alias("users"))
    frags = g.fragments.agg(F.count(F.lit(1)).alias("fragments"), F.sum("foot").cast("long").alias("foot"))
    return links.crossJoin(users).crossJoin(frags)


def cap_error(used, cap: int):
    """Signed percentage by which the used capacity misses the cap."""
    return F.round(100.0 * (used - F.lit(cap)) / F.lit(cap), 6)


def gain_per_cost(gain, used):
    return F.when(used > 0, F.round(gain / used, 9)).otherwise(F.lit(0.0))


def cap_recursion(spark: SparkSession, start: float = 2.0, steps: int = 5) -> DataFrame:
    """Overshoot in units of the cap when the labels of low gain are dropped in expectation: u - (u - 1) / u * (1 - 1 / u) * u ... iterated as a recursive query."""
    return spark.sql(f"WITH RECURSIVE r(step, used) AS (SELECT 0, CAST({start} AS DOUBLE) UNION ALL SELECT step + 1, used - (1 - 1 / used) FROM r WHERE step < {steps}) SELECT step, round(used, 9) AS used, round(100 * (used - 1), 6) AS error_pct FROM r")


def cap_recursion_of(starts: DataFrame, key: str, steps: int = 5) -> DataFrame:
    """The same from a start of each key: (key, used in units of the cap)."""
    text = f"WITH RECURSIVE r(k, step, used) AS (SELECT {key}, 0, used FROM {{starts}} UNION ALL SELECT k, step + 1, used - (1 - 1 / used) FROM r WHERE step < {steps}) SELECT k AS {key}, step, round(used, 9) AS used, round(100 * (used - 1), 6) AS error_pct FROM r"
    return starts.sparkSession.sql(text, starts=starts)
