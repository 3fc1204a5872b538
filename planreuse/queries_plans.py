"""Queries over real logical plans: harvesting, reuse, refresh and rewriting."""

from __future__ import annotations

import uuid
from collections import Counter
from dataclasses import dataclass, field
from datetime import date
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from planreuse import baselines, measures
from planreuse.graph import Graph, repeated_only, saved, with_bounds
from planreuse.labeler import LabelerConfig, run_labeler
from planreuse.plans.catalog import Catalog, build_job, job_list
from planreuse.plans.harvest import PLAN_SCHEMA, PlanNode, find_clashes, walk_plan, wide_plans
from planreuse.plans.rewrite import LEVEL, PlanStore, frame_of, rewrite
from planreuse.plans.store import FragmentStore, fragment_stats, job_result, recurring_jobs, refresh_plan, with_store
from planreuse.queries_core import cap_of, register
from planreuse.tables import at_a_time, commit, shared_folder, table
from planreuse.workloads.nested import number



def n_jobs(spark: SparkSession, sf: str) -> int:
    """The job list grows with the tables: 200, 1,000 and 5,000 jobs for 1,500, 15,000 and 150,000 orders."""
    return max(24, round(200 * (table(spark, sf, "orders").count() / 1500) ** 0.7))


@dataclass
class Harvest:
    """Plans are walked once per distinct template and parameters; jobs refer to them."""

    plans: list[tuple[str, tuple, list[PlanNode]]]
    jobs: list[tuple[int, int]]  # job id, plan
    keep: dict  # a logical plan of each signature
    rows: dict[str, int] = field(default_factory=dict)  # observed rows by signature

    def sharing(self) -> dict[str, int]:
        """Jobs by signature."""
        times = Counter(p for _, p in self.jobs)
        out: Counter = Counter()
        for i, (_, _, nodes) in enumerate(self.plans):
            out.update({sig: times[i] for sig in {n.sig for n in nodes if n.sig}})
        return out


_HARVESTS: dict[tuple, Harvest] = {}


def harvested(spark: SparkSession, sf: str, level: str = LEVEL) -> Harvest:
    """Held for the session, as several queries look at the same plans."""
    key = (spark.sparkContext.applicationId, sf, level)
    if key not in _HARVESTS:
        c = Catalog(spark, sf)
        jobs = job_list(n_jobs(spark, sf))
        distinct = sorted({(t, p) for _, t, p in jobs}, key=str)
        at = {x: i for i, x in enumerate(distinct)}
        for t in sorted({t for t, _ in distinct}):  # schemas are read once, before the threads ask for them
            build_job(c, t, next(p for x, p in distinct if x == t))

        def walk(x: tuple) -> tuple[list[PlanNode], dict]:
            own: dict = {}
            return walk_plan(build_job(c, *x), level, keep=own), own

        with wide_plans(spark, level):  # for all threads: what one of them restores is wide too
            walked = at_a_time(spark, walk, distinct)
        keep: dict = {}
        for _, own in walked:
            keep = own | keep
        plans = [(t, p, nodes) for (t, p), (nodes, _) in zip(distinct, walked, strict=True)]
        _HARVESTS[key] = Harvest(plans, [(j, at[t, p]) for j, t, p in jobs], keep)
    return _HARVESTS[key]


def nodes_of(spark: SparkSession, h: Harvest) -> DataFrame:
    """Plan nodes of every job."""
    nodes = spark.createDataFrame([(i, t, n.node_id, n.parent_id, n.pre, n.post, n.op, n.sig, n.bytes, n.n_nodes, list(n.above)) for i, (t, _, own) in enumerate(h.plans) for n in own], "plan int, " + PLAN_SCHEMA.split(", ", 1)[1])
    jobs = spark.createDataFrame(h.jobs, "job_id long, plan int")
    return jobs.join(F.broadcast(nodes), "plan").drop("plan")


ROW_FOR_ROW = frozenset(("Project", "Window", "Sort"))  # as many rows as the child has


def scalars(spark: SparkSession, build: dict, together: int = 8) -> dict:
    """The number n that each DataFrame of one row holds, by its key: some of them to a Spark job, which shares their exchanges, and some jobs at a time."""

    def run(some: list) -> list[tuple]:
        each = [build[key]().select(F.lit(k).alias("k"), F.col("n").cast("long")) for k, key in enumerate(some)]
        return [(some[k], n) for k, n in reduce(DataFrame.union, each).collect()]

    keys = list(build)
    return dict(x for found in at_a_time(spark, run, [keys[i : i + together] for i in range(0, len(keys), together)]) for x in found)


def counted(spark: SparkSession, plans: dict[str, object]) -> dict[str, int]:
    """Rows of each plan."""
    return scalars(spark, {sig: lambda plan=plan: frame_of(spark, plan).agg(F.count(F.lit(1)).alias("n")) for sig, plan in plans.items()})


def observe(spark: SparkSession, h: Harvest, share: float = 0.5) -> None:
    """Rows of the fragments of the first jobs of the list, as their runs would record them, where two jobs or more of the whole list have them; and of all relations. What keeps its child's rows is not counted again."""
    shared = h.sharing()
    ran = {p for j, p in h.jobs if j < share * len(h.jobs)}
    source: dict[str, str] = {}  # the fragment whose rows are counted
    for i, (_, _, nodes) in enumerate(h.plans):
        child = {n.parent_id: n for n in nodes}
        for n in nodes:
            if n.sig and n.sig not in h.rows and n.sig not in source and (n.n_nodes == 1 or (i in ran and shared[n.sig] > 1)):
                below = n
                while below.op in ROW_FOR_ROW and below.n_nodes > 1 and child[below.node_id].sig:
                    below = child[below.node_id]
                source[n.sig] = below.sig
    rows = counted(spark, {sig: h.keep[sig] for sig in dict.fromkeys(source.values())})
    h.rows.update({sig: rows[below] for sig, below in source.items()})


def plan_graph(spark: SparkSession, sf: str) -> Graph:
    """Fragments are signatures in two jobs or more. A fragment's work is the rows of the relations below it, its gain the work less its own rows, its footprint its rows by the width of a row. Rows are observed where an earlier job ran the fragment, else the optimizer's estimate by bytes. Scans earn nothing and drop out; a job's user and unit are a customer and its region."""
    h = harvested(spark, sf)
    if not h.rows:
        observe(spark, h)
    seen = spark.createDataFrame([(s, n) for s, n in h.rows.items()], "frag_id string, work long")
    own = [(i, n.sig, sum(h.rows.get(x, 0) for x in n.leaves), max(1, n.width), min(n.bytes, 1 << 50) // max(1, n.width)) for i, (_, _, nodes) in enumerate(h.plans) for n in nodes if n.sig]
    nodes = spark.createDataFrame(own, "plan int, sig string, below long, width long, estimate long")
    each = nodes.groupBy("plan", "sig").agg(F.max("below").alias("below"), F.max("width").alias("width"), F.max("estimate").alias("estimate"))
    frags = each.groupBy(F.col("sig").alias("frag_id")).agg(F.max("estimate").alias("estimate"))
    out = fragment_stats(frags, seen, frags).select(F.col("frag_id").alias("sig"), F.col("work").alias("n_rows"))
    jobs = spark.createDataFrame(h.jobs, "job_id long, plan int")
    customers = table(spark, sf, "customer").join(F.broadcast(table(spark, sf, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).select(F.col("c_custkey").alias("user_id"), F.col("n_regionkey").alias("unit_id"))
    top = customers.agg(F.max("user_id")).first()[0] or 1
    users = jobs.withColumn("user_id", 1 + F.pmod(number(F.concat(F.lit("u"), (F.col("job_id") % 97).cast("string"))), F.lit(top))).join(customers, "user_id", "left")
    cost = each.groupBy("plan").agg(F.max("below").alias("cost"))
    job_rows = users.join(F.broadcast(cost), "plan").select("job_id", "user_id", F.coalesce("unit_id", F.lit(0)).alias("unit_id"), F.lit(1).cast("long").alias("weight"), "cost")
    priced = each.join(out, "sig").select("plan", number(F.col("sig")).alias("frag_id"), saved(F.col("below"), F.least("n_rows", "below")).alias("gain"), F.greatest(F.col("n_rows") * F.col("width"), F.lit(1)).cast("long").alias("foot"))
    links = commit(repeated_only(jobs.join(F.broadcast(priced), "plan")).where("gain >= 1"))
    ids = {s: n for s, n in spark.createDataFrame([(s,) for s in h.keep], "s string").select("s", number(F.col("s"))).collect()}
    pairs = sorted({(i, min(ids[n.sig], ids[a]), max(ids[n.sig], ids[a])) for i, (_, _, nodes_) in enumerate(h.plans) for n in nodes_ if n.sig for a in n.above if a != n.sig})
    alive = links.select("job_id", "frag_id")
    met = jobs.join(F.broadcast(spark.createDataFrame(pairs, "plan int, lo long, hi long")), "plan").join(alive.withColumnRenamed("frag_id", "lo"), ["job_id", "lo"]).join(alive.withColumnRenamed("frag_id", "hi"), ["job_id", "hi"]).select("job_id", "lo", "hi")
    bare = links.select("job_id", "frag_id", "gain", F.lit(None).cast("string").alias("clash_class"))
    return Graph(commit(job_rows), commit(with_bounds(links.groupBy("frag_id").agg(F.max("foot").alias("foot")), bare)), bare, commit(met))


register("enumerate_fragments", lambda spark, sf: nodes_of(spark, harvested(spark, sf, "optimized")).groupBy("template_id", "op").agg(F.count(F.lit(1)).alias("nodes"), F.count_distinct("sig").alias("fragments")))


def levels(spark: SparkSession, sf: str) -> DataFrame:
    """How much two jobs share at each level: unique fragments, and those in two jobs or more. Column pruning hides sharing."""
    rows = []
    for level in ("analyzed", "optimized", "optimized_keep_columns"):
        n = harvested(spark, sf, level).sharing()
        rows.append((level, len(n), sum(x > 1 for x in n.values())))
    return spark.createDataFrame(rows, "level string, fragments long, shared long")


register("fragment_levels", levels)


def clashes_by_interval(spark: SparkSession, sf: str) -> DataFrame:
    """Clashes from the ancestors that each node names, and from comparing the intervals of all nodes of a plan: how many differ."""
    h = harvested(spark, sf)
    want = set()
    for i, (_, _, nodes) in enumerate(h.plans):
        own = [n for n in nodes if n.sig]
        want |= {(i, *sorted((a.sig, b.sig))) for a in own for b in own if a.pre < b.pre and b.post < a.post and a.sig != b.sig}
    plans = nodes_of(spark, Harvest(h.plans, [(i, i) for i in range(len(h.plans))], {}))
    got = {tuple(r) for r in find_clashes(plans).collect()}
    return spark.createDataFrame([(len(want) > 0, len(want ^ got))], "any_clash boolean, differences long")


register("plan_clashes_agree", clashes_by_interval, "SELECT true AS any_clash, CAST(0 AS BIGINT) AS differences")


def depth(spark: SparkSession, sf: str) -> DataFrame:
    """Depth of every node of a made-up plan table by nesting: the region-nation hierarchy as intervals."""
    n = table(spark, sf, "nation").select(F.col("n_regionkey").cast("long").alias("job_id"), (F.col("n_nationkey") + 1).cast("long").alias("pre"))
    a = n.select("job_id", "pre", (100 - F.col("pre")).alias("post"))
    b = a.select(F.col("job_id"), F.col("pre").alias("p2"), F.col("post").alias("q2"))
    return a.join(b, "job_id").where("p2 <= pre and post <= q2").groupBy("job_id", "pre").agg(F.count(F.lit(1)).alias("depth"))


register("plan_nodes_depth", depth, "SELECT CAST(a.n_regionkey AS BIGINT) AS job_id, CAST(a.n_nationkey + 1 AS BIGINT) AS pre, count(*) AS depth FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND b.n_nationkey <= a.n_nationkey GROUP BY 1, 2")
def plan_profile(spark: SparkSession, sf: str) -> DataFrame:
    """Overlap of the plan workload, with the share of all jobs and users that it concerns."""
    g = plan_graph(spark, sf)
    all_ = g.jobs.agg(F.count(F.lit(1)).alias("all_jobs"), F.count_distinct("user_id").alias("all_users"))
    return measures.profile(g).crossJoin(all_).withColumn("jobs_pct", F.round(100.0 * F.col("jobs") / F.col("all_jobs"), 3)).withColumn("users_pct", F.round(100.0 * F.col("users") / F.col("all_users"), 3))


register("plan_workload_profile", plan_profile)


def plan_selection(spark: SparkSession, sf: str) -> DataFrame:
    """Labeler and baselines on harvested plans at 10 % of the footprints."""
    g = plan_graph(spark, sf)
    cap = max(1, cap_of(g, 10))
    r = run_labeler(g, LabelerConfig(cap=cap, rounds=10, patience=None, solver="bnb", skip_unchanged=True))
    best = max((t for t in r.trace if t["cap_used"] <= cap), key=lambda t: t["gain"], default={"gain": 0, "cap_used": 0})
    rows = [("labeler_best_feasible", best["gain"], best["cap_used"]), ("labeler_last", r.trace[-1]["gain"], r.trace[-1]["cap_used"])]
    for by in baselines.RANKINGS:
        e = measures.evaluate(baselines.rank_fill(g, by, cap), g, cap, "bnb").first()
        rows.append((by, e["gain"], e["cap_used"]))
    return spark.createDataFrame([(*x, cap) for x in rows], "method string, gain long, cap_used long, cap long")


register("plan_selection", plan_selection)


def plan_table1(spark: SparkSession, sf: str) -> DataFrame:
    """One unit's jobs against all jobs at a cap of 10 % of the footprints, 10 rounds: selected fragments, impacted jobs and users, savings."""
    whole = plan_graph(spark, sf)
    unit = whole.jobs.groupBy("unit_id").count().orderBy(F.desc("count"), "unit_id").first()["unit_id"]
    out = None
    for name, jobs in (("unit", whole.jobs.where(F.col("unit_id") == unit)), ("all", whole.jobs)):
        links = whole.links.join(jobs.select("job_id"), "job_id", "left_semi")
        links = links.join(links.groupBy("frag_id").count().where("count > 1").select("frag_id"), "frag_id", "left_semi").select("job_id", "frag_id", "gain", "clash_class")
        g = Graph(jobs, with_bounds(whole.fragments.select("frag_id", "foot"), links), links, whole.clashes.join(jobs.select("job_id"), "job_id", "left_semi"))
        r = run_labeler(g, LabelerConfig(cap=max(1, cap_of(g, 10)), rounds=10, patience=None, solver="bnb", skip_unchanged=True, pick="best_feasible"))
        one = measures.summary(r.choices, r.labels, g).select(F.lit(name).alias("workload"), "*")
        out = one if out is None else out.unionByName(one)
    return out


register("plan_table1", plan_table1)


@dataclass
class Loop:
    harvest: Harvest
    store: PlanStore
    chosen: dict[int, set[str]]  # signatures that a plan's jobs read, by plan
    labels: DataFrame


def close_loop(spark: SparkSession, sf: str, percent: float = 10.0) -> Loop:
    """Harvest, select under a cap, and store what the selection lets jobs read."""
    g = plan_graph(spark, sf)
    h = harvested(spark, sf)
    r = run_labeler(g, LabelerConfig(cap=max(1, cap_of(g, percent)), rounds=10, patience=None, solver="bnb", skip_unchanged=True, pick="best_feasible"))
    sigs = {n: s for s, n in spark.createDataFrame([(s,) for s in h.keep], "s string").select("s", number(F.col("s"))).collect()}
    plan_of_job = dict(h.jobs)
    chosen: dict[int, set[str]] = {}
    for job, frag in r.choices.select("job_id", "frag_id").collect():  # jobs of the list, which the driver made
        chosen.setdefault(plan_of_job[job], set()).add(sigs[frag])
    store = PlanStore(spark, f"{shared_folder(spark).rstrip('/')}/plans_{uuid.uuid4().hex}")
    store.add_all({sig: h.keep[sig] for sig in sorted(set().union(*chosen.values()))})
    return Loop(h, store, chosen, r.labels)


def difference(a: DataFrame, b: DataFrame) -> DataFrame:
    """(n): rows by which two results differ, each as often as one has it more than the other."""
    each = reduce(DataFrame.union, (x.toDF(*(f"c{i}" for i in range(len(x.columns)))).select(F.to_json(F.struct("*")).alias("r"), F.lit(k).alias("k")) for x, k in ((a, 1), (b, -1))))
    return each.groupBy("r").agg(F.abs(F.sum("k")).alias("k")).agg(F.coalesce(F.sum("k"), F.lit(0)).alias("n"))


def closed_loop(spark: SparkSession, sf: str) -> DataFrame:
    """By template: plans, those rewritten, subtrees read from the store, and rows by which the rewritten plans' results differ from the originals'; every rewritten plan is run both ways. The manifest is read anew, as another session would."""
    loop = close_loop(spark, sf)
    c = Catalog(spark, sf)
    store = PlanStore(spark, loop.store.root)
    rows: dict[str, list[int]] = {}
    plans = loop.harvest.plans

    def run(i: int) -> tuple[DataFrame, DataFrame, int]:
        df = build_job(c, *plans[i][:2])
        return df, *rewrite(df, store, loop.chosen[i])

    reads = [i for i in range(len(plans)) if i in loop.chosen]
    for t in sorted({plans[i][0] for i in reads}):  # schemas are read once, before the threads ask for them
        build_job(c, *next(plans[i][:2] for i in reads if plans[i][0] == t))
    with wide_plans(spark, LEVEL):  # for all threads: what one of them restores is wide too
        new = dict(zip(reads, at_a_time(spark, run, reads), strict=True))
    for i, (t, _, _) in enumerate(plans):
        row = rows.setdefault(t, [0, 0, 0, 0])
        replaced = new[i][2] if i in new else 0
        row[0] += 1
        row[1] += replaced > 0
        row[2] += replaced
    for i, n in scalars(spark, {i: lambda a=a, b=b: difference(a, b) for i, (a, b, replaced) in new.items() if replaced}).items():
        rows[loop.harvest.plans[i][0]][3] += n
    return spark.createDataFrame([(t, *r) for t, r in sorted(rows.items())], "template string, plans int, rewritten int, replaced int, differences long")


register("plan_closed_loop", closed_loop)
register("plan_rewrites_equal", lambda spark, sf: closed_loop(spark, sf).agg((F.sum("rewritten") > 0).alias("any_rewritten"), F.sum("differences").alias("differences")), "SELECT true AS any_rewritten, CAST(0 AS BIGINT) AS differences")


def rewritten(spark: SparkSession, sf: str) -> DataFrame:
    """Three jobs computed plainly and over stored inner nodes: rows that differ."""
    c = Catalog(spark, sf)
    store = FragmentStore(spark, f"{shared_folder(spark).rstrip('/')}/store_{uuid.uuid4().hex}")
    store.materialize("lines:F", c.lines_by_status("F"))
    store.materialize("nation:F", c.lines_with_nation("F"))
    over = with_store(c, store, {"lines:F", "nation:F"})
    out = None
    for t in ("J1", "J2", "J5"):
        a, b = job_result(c, t, ("F",)), job_result(over, t, ("F",))
        one = a.exceptAll(b).unionByName(b.exceptAll(a)).agg(F.count(F.lit(1)).alias("differences")).select(F.lit(t).alias("template"), "differences")
        out = one if out is None else out.unionByName(one)
    return out


register("rewritten_job_equals_original", rewritten, "SELECT * FROM (VALUES ('J1', CAST(0 AS BIGINT)), ('J2', CAST(0 AS BIGINT)), ('J5', CAST(0 AS BIGINT))) t(template, differences)")


def stored_job(spark: SparkSession, sf: str) -> DataFrame:
    """A job over the store, equal to the plain query."""
    c = Catalog(spark, sf)
    store = FragmentStore(spark, f"{shared_folder(spark).rstrip('/')}/store_{uuid.uuid4().hex}")
    store.materialize("lines:O", c.lines_by_status("O"))
    return build_job(with_store(c, store, {"lines:O"}), "J1", ("O",))


register("job_over_store", stored_job, "SELECT o_custkey, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS cents FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE o_orderstatus = 'O' GROUP BY 1")


def refresh(spark: SparkSession, sf: str) -> DataFrame:
    """Event types as fragments, days as batches; all days but the last two are stored."""
    e = table(spark, sf, "events").select("event_type", F.date_format("ts", "yyyyMMdd").cast("long").alias("batch"))
    frags = e.select(F.col("event_type").alias("frag_id"), F.lit("events").alias("input")).distinct()
    batches = e.select(F.lit("events").alias("input"), "batch").distinct()
    stored = e.where("batch < 20240120").select(F.col("event_type").alias("frag_id"), "batch").distinct()
    return refresh_plan(frags, batches, stored)


register("refresh_needed", refresh, "SELECT DISTINCT f.event_type AS frag_id, b.batch FROM (SELECT DISTINCT event_type FROM events) f, (SELECT DISTINCT CAST(strftime(ts, '%Y%m%d') AS BIGINT) AS batch FROM events) b WHERE NOT EXISTS (SELECT 1 FROM events e WHERE e.event_type = f.event_type AND CAST(strftime(e.ts, '%Y%m%d') AS BIGINT) = b.batch AND b.batch < 20240120)")


def recurring(spark: SparkSession, sf: str) -> DataFrame:
    e = table(spark, sf, "events").select(F.concat_ws(":", "event_type", F.col("user_id").cast("string")).alias("template"), F.expr("unix_micros(cast(ts as timestamp)) div 86400000000").alias("day"))
    return recurring_jobs(e, "template", "day")


register("recurring_jobs", recurring, """SELECT template, period, share FROM (SELECT template, gap AS period, round(n::DOUBLE / sum(n) OVER (PARTITION BY template), 6) AS share, row_number() OVER (PARTITION BY template ORDER BY n DESC, gap) AS r FROM (
SELECT template, gap, count(*) AS n FROM (SELECT template, day - lag(day) OVER (PARTITION BY template ORDER BY day) AS gap FROM (SELECT DISTINCT event_type || ':' || CAST(user_id AS VARCHAR) AS template, epoch_us(ts) // 86400000000 AS day FROM events)) WHERE gap IS NOT NULL GROUP BY 1, 2)) WHERE r = 1""")


def recurrence_of_plans(spark: SparkSession, sf: str) -> DataFrame:
    """Two jobs that run with another date each time, one on every day with events and one on every third day of the calendar: they are told by their recurring signatures, and their periods are found."""
    e = table(spark, sf, "events")
    rows = []
    for day in sorted(r["day"] for r in e.where("ts is not null").select(F.col("ts").cast("date").alias("day")).distinct().collect()):
        daily = e.where(F.col("ts") >= F.lit(f"{day}").cast("timestamp")).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))
        number = (day - date(1970, 1, 1)).days
        rows.append((walk_plan(daily, LEVEL, "recurring")[0].sig, number))
        if number % 3 == 0:
            third = e.where(F.col("ts") < F.lit(f"{day}").cast("timestamp")).groupBy("user_id").agg(F.max("value").alias("top"))
            rows.append((walk_plan(third, LEVEL, "recurring")[0].sig, number))
    return recurring_jobs(spark.createDataFrame(rows, "template string, day int"), "template", "day").select("period", "share")


register("plan_recurrence", recurrence_of_plans, """WITH days AS (SELECT DISTINCT epoch_us(ts) // 86400000000 AS day FROM events WHERE ts IS NOT NULL), runs AS (SELECT 1 AS job, day FROM days UNION ALL SELECT 3, day FROM days WHERE day % 3 = 0)
SELECT CAST(period AS INTEGER) AS period, share FROM (SELECT job, gap AS period, round(n::DOUBLE / sum(n) OVER (PARTITION BY job), 6) AS share, row_number() OVER (PARTITION BY job ORDER BY n DESC, gap) AS r FROM (SELECT job, gap, count(*) AS n FROM (SELECT job, day - lag(day) OVER (PARTITION BY job ORDER BY day) AS gap FROM runs) WHERE gap IS NOT NULL GROUP BY 1, 2)) WHERE r = 1""")


def stats(spark: SparkSession, sf: str) -> DataFrame:
    """Brands as fragments: observed work where the part was sold often, else an estimate from its size."""
    p = table(spark, sf, "part").select(F.col("p_partkey").alias("frag_id"), F.col("p_size").cast("long").alias("estimate"))
    seen = table(spark, sf, "lineitem").groupBy(F.col("l_partkey").alias("frag_id")).agg(F.count(F.lit(1)).alias("work")).where("work > 30")
    return fragment_stats(p, seen, p)


register("stats_fallback", stats, "SELECT p_partkey AS frag_id, coalesce(n, CAST(p_size AS BIGINT)) AS work, CASE WHEN n IS NULL THEN 'estimate' ELSE 'observed' END AS source FROM part LEFT JOIN (SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY 1 HAVING count(*) > 30) ON l_partkey = p_partkey")
