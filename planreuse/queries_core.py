"""Queries of the problem definition, the labeler, baselines and measures, with their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from planreuse import baselines, measures
from planreuse.graph import fragment_cost, repeated_only, workload_cost
from planreuse.labeler import LabelerConfig, init_labels, labeler_sql, run_labeler
from planreuse.local.bnb import SolveOptions
from planreuse.local.solve import clash_free, interaction_fraction, pack_jobs, set_gain, solve_packed, solve_sets, solve_window
from planreuse.prob import State, flip_probability, flip_probability_sql
from planreuse.queries import ORACLES, QUERIES
from planreuse.tables import table
from planreuse.workloads.basket import basket_graph, basket_sql, occurrences

Q, O = QUERIES, ORACLES


def cap_of(g, percent: float = 5.0) -> int:
    """A cap as a share of all footprints."""
    total = g.fragments.agg(F.sum("foot")).first()[0] or 0
    return int(total * percent // 100)


def cap_sql(percent: float = 5.0) -> str:
    return f"(SELECT CAST(floor(sum(foot) * {percent} / 100) AS BIGINT) FROM fragments)"


def register(name: str, query, sql: str | None = None) -> None:
    Q[name] = query
    if sql is not None:
        O[name] = sql


def with_(body: str, more: str = "", **kw) -> str:
    return f"WITH {basket_sql(**kw)}{',' + chr(10) + more if more else ''}\n{body}"


WINDOW = "w AS (SELECT job_id, frag_id, gain FROM (SELECT *, row_number() OVER (PARTITION BY job_id, clash_class ORDER BY gain DESC, frag_id) AS k FROM links) WHERE k = 1)"


# --- problem definition -------------------------------------------------------------------


def workload_cost_query(spark: SparkSession, sf: str) -> DataFrame:
    g = basket_graph(spark, sf)
    return workload_cost(g.jobs, solve_window(g.links).where("used"), weights=True)


register("workload_cost", workload_cost_query, with_("SELECT CAST(sum(cost * weight) AS BIGINT) AS total, CAST(sum((cost - coalesce(s, 0)) * weight) AS BIGINT) AS after FROM jobs LEFT JOIN (SELECT job_id, sum(gain) AS s FROM w GROUP BY 1) x USING (job_id)", WINDOW))
register("repeated_fragments", lambda spark, sf: repeated_only(occurrences(spark, sf)).groupBy("frag_id").agg(F.count(F.lit(1)).alias("n_jobs"), F.sum("n_occ").alias("n_occ")), with_("SELECT frag_id, count(*) AS n_jobs, CAST(sum(n_occ) AS BIGINT) AS n_occ FROM occ GROUP BY 1 HAVING count(*) > 1"))
register("fragment_gain", lambda spark, sf: basket_graph(spark, sf).links.select("job_id", "frag_id", "gain"), with_("SELECT job_id, frag_id, gain FROM links"))
register("fragment_gain_shuffle", lambda spark, sf: basket_graph(spark, sf, access="scan_plus_shuffle").links.select("job_id", "frag_id", "gain"), with_("SELECT job_id, frag_id, gain FROM links", access="scan_plus_shuffle"))
register("clash_pairs", lambda spark, sf: basket_graph(spark, sf).clashes, with_("SELECT job_id, lo, hi FROM clashes"))
register("clash_pairs_type", lambda spark, sf: basket_graph(spark, sf, clash="type").clashes, with_("SELECT job_id, lo, hi FROM clashes", clash="type"))
register("set_gain_per_job", lambda spark, sf: set_gain(basket_graph(spark, sf)), with_("SELECT job_id, CAST(sum(gain) AS BIGINT) AS gain FROM w GROUP BY 1", WINDOW))
register("workload_gain", lambda spark, sf: set_gain(basket_graph(spark, sf)).agg(F.sum("gain").alias("gain")), with_("SELECT CAST(sum(gain) AS BIGINT) AS gain FROM w", WINDOW))


def fragment_cost_query(spark: SparkSession, sf: str) -> DataFrame:
    g = basket_graph(spark, sf)
    return fragment_cost(g.fragments, {"foot": 3, "n_jobs": 2})


register("fragment_cost", fragment_cost_query, with_("SELECT frag_id, CAST(3 * foot + 2 * n_jobs AS BIGINT) AS foot FROM fragments"))


def evaluate_query(spark: SparkSession, sf: str) -> DataFrame:
    g = basket_graph(spark, sf, hold=True)
    cap = cap_of(g, 10)
    return measures.evaluate(baselines.rank_fill(g, "total_gain", cap), g, cap)


def _picked(by: str, percent: float) -> str:
    return baselines.rank_fill_sql(by, cap_sql(percent)) + """,
pw AS (SELECT job_id, frag_id, gain FROM (SELECT l.*, row_number() OVER (PARTITION BY job_id, clash_class ORDER BY gain DESC, l.frag_id) AS k FROM links l JOIN pick USING (frag_id)) WHERE k = 1)"""


_EVALUATED = "SELECT CAST(coalesce((SELECT sum(gain) FROM pw), 0) AS BIGINT) AS gain, CAST(coalesce((SELECT sum(foot) FROM fragments JOIN pick USING (frag_id)), 0) AS BIGINT) AS cap_used"
register("evaluate_selection", evaluate_query, with_(f"SELECT *, CAST(cap_used <= {cap_sql(10)} AS INT) AS feasible FROM ({_EVALUATED})", _picked("total_gain", 10)))
register("weighted_gain", lambda spark, sf: (g := basket_graph(spark, sf)) and set_gain(g).join(g.jobs, "job_id").agg(F.sum(F.col("gain") * F.col("weight")).alias("gain")), with_("SELECT CAST(sum(gain * weight) AS BIGINT) AS gain FROM w JOIN jobs USING (job_id)", WINDOW))

# --- baselines ----------------------------------------------------------------------------

for _by in baselines.RANKINGS:

    def _ranked(spark: SparkSession, sf: str, by: str = _by) -> DataFrame:
        g = basket_graph(spark, sf, hold=True)
        cap = cap_of(g, 5)
        return measures.evaluate(baselines.rank_fill(g, by, cap), g, cap)

    register(f"rank_{_by}", _ranked, with_(f"SELECT *, CAST(cap_used <= {cap_sql(5)} AS INT) AS feasible FROM ({_EVALUATED})", _picked(_by, 5)))


def fill_rules(spark: SparkSession, sf: str) -> DataFrame:
    g = basket_graph(spark, sf, hold=True)
    cap = cap_of(g, 5)
    out = None
    for rule in ("prefix_within", "prefix_cross", "skip"):
        one = baselines.rank_fill(g, "gain_density", cap, rule).join(g.fragments, "frag_id").agg(F.count(F.lit(1)).alias("picked"), F.sum("foot").cast("long").alias("cap_used")).select(F.lit(rule).alias("fill"), "picked", "cap_used")
        out = one if out is None else out.unionByName(one)
    return out


register(
    "fill_rules", fill_rules,
    with_("""SELECT 'prefix_within' AS fill, count(*) AS picked, CAST(sum(foot) AS BIGINT) AS cap_used FROM upto WHERE u <= cap
UNION ALL SELECT 'prefix_cross', count(*), CAST(sum(foot) AS BIGINT) FROM upto WHERE u - foot <= cap
UNION ALL SELECT 'skip', max(picked), max(used) FROM fold""",
          baselines.rank_fill_sql("gain_density", cap_sql(5)) + f""",
upto AS (SELECT *, sum(foot) OVER (ORDER BY score DESC, frag_id ROWS UNBOUNDED PRECEDING) AS u, row_number() OVER (ORDER BY score DESC, frag_id) AS k, {cap_sql(5)} AS cap FROM ranked),
fold AS (SELECT * FROM (WITH RECURSIVE f(k, used, picked) AS (SELECT CAST(0 AS BIGINT), CAST(0 AS BIGINT), CAST(0 AS BIGINT) UNION ALL
  SELECT f.k + 1, CAST(f.used + CASE WHEN f.used + upto.foot <= upto.cap THEN upto.foot ELSE 0 END AS BIGINT), f.picked + CASE WHEN f.used + upto.foot <= upto.cap THEN 1 ELSE 0 END FROM f JOIN upto ON upto.k = f.k + 1) SELECT * FROM f))"""),
)
register("no_reuse", lambda spark, sf: workload_cost(basket_graph(spark, sf).jobs), with_("SELECT CAST(sum(cost) AS BIGINT) AS total, CAST(sum(cost) AS BIGINT) AS after FROM jobs"))

# --- flip probabilities -------------------------------------------------------------------


def _probed(norm: str, strict: bool):
    """Probabilities after a made-up round: every third fragment kept, each with half its best gain, at three times the used capacity of that."""

    def query(spark: SparkSession, sf: str) -> DataFrame:
        g = basket_graph(spark, sf)
        cap = cap_of(g, 20)
        t = g.fragments.select("frag_id", "foot", "best", (F.pmod("frag_id", F.lit(3)) == 0).alias("kept")).withColumn("cur", F.when(F.col("kept"), F.expr("best div 2")).otherwise(F.lit(0)).cast("long"))
        r = t.agg(F.sum(F.when(F.col("kept"), F.col("foot"))).alias("u"), F.sum("cur").alias("g"), F.sum("best").alias("b"), F.sum(F.col("kept").cast("int")).alias("k"), F.max("cur").alias("m")).first()
        s = State(int(r["u"]), int(r["g"]), int(r["b"]), cap, int(r["k"]), int(r["m"]))
        return t.select("frag_id", F.round(flip_probability(s, strict, norm), 9).alias("p"))

    return query


_PROBE = "t AS (SELECT *, CASE WHEN kept THEN best // 2 ELSE 0 END AS cur FROM (SELECT frag_id, foot, best, frag_id % 3 = 0 AS kept FROM fragments)),\ns AS (SELECT CAST(sum(foot) FILTER (kept) AS BIGINT) AS used, CAST(sum(cur) AS BIGINT) AS gain, CAST(sum(best) AS BIGINT) AS best, count(*) FILTER (kept) AS kept, CAST(max(cur) AS BIGINT) AS top FROM t)"
for _name, _norm, _strict in (("flip_probability", "none", False), ("flip_probability_strict", "none", True), ("flip_probability_log", "log", False), ("flip_probability_exp", "exp", False), ("flip_probability_max", "max", False)):
    register(_name, _probed(_norm, _strict), with_(f"SELECT frag_id, round({flip_probability_sql('s', cap_sql(20), _strict, _norm)}, 9) AS p FROM t, s", _PROBE))


def flip_norms(spark: SparkSession, sf: str) -> DataFrame:
    one = [_probed(n, False)(spark, sf).select("frag_id", F.col("p").alias(f"p_{n}")) for n in ("none", "log", "exp", "max")]
    return one[0].join(one[1], "frag_id").join(one[2], "frag_id").join(one[3], "frag_id")


register("flip_probability_norms", flip_norms, with_("SELECT frag_id, " + ", ".join(f"round({flip_probability_sql('s', cap_sql(20), False, n)}, 9) AS p_{n}" for n in ("none", "log", "exp", "max")) + " FROM t, s", _PROBE))
register("init_labels", lambda spark, sf: init_labels(basket_graph(spark, sf).fragments, 0.3, 42).select("frag_id", F.col("kept").cast("int").alias("kept")), with_("SELECT frag_id, CAST(kept AS INT) AS kept FROM t0", labeler_sql(1, 0, init_prob=0.3)))

# --- labeler ------------------------------------------------------------------------------


def labeler(spark: SparkSession, sf: str, percent: float = 5.0, unit: int | None = None, grain: str = "order", clash: str = "brand", **kw):
    g = basket_graph(spark, sf, grain, clash, unit, hold=True)
    return g, run_labeler(g, LabelerConfig(cap=cap_of(g, percent), **kw))


def labels_out(labels: DataFrame) -> DataFrame:
    return labels.select("frag_id", F.col("kept").cast("int").alias("kept"), "cur")


def _labels_sql(rounds: int, total: int = 4, **kw) -> str:
    return with_(f"SELECT frag_id, CAST(kept AS INT) AS kept, cur FROM t{rounds}", labeler_sql(cap_sql(5), rounds, total, **kw))


for _r in range(4):

    def _rounds(spark: SparkSession, sf: str, r: int = _r) -> DataFrame:
        g = basket_graph(spark, sf, hold=True)
        if r == 0:
            return labels_out(init_labels(g.fragments, 0.0, 42))
        return labels_out(run_labeler(g, LabelerConfig(cap=cap_of(g), rounds=r, schedule="none", patience=None)).labels)

    register(f"labeler_round_{_r}", _rounds, _labels_sql(_r, schedule="none"))
register("labeler_selected", lambda spark, sf: labels_out(labeler(spark, sf, rounds=4, strict_from=0.5, patience=None)[1].labels), _labels_sql(4, strict_from=0.5))
register("labeler_periodic", lambda spark, sf: labels_out(labeler(spark, sf, rounds=6, schedule="periodic", patience=None)[1].labels), _labels_sql(6, 6, schedule="periodic"))
register("labeler_init_half", lambda spark, sf: labels_out(labeler(spark, sf, rounds=2, schedule="none", init_prob=0.0, seed=7, norm="max", patience=None)[1].labels), _labels_sql(2, 2, schedule="none", seed=7, norm="max"))


def trace_query(spark: SparkSession, sf: str) -> DataFrame:
    return labeler(spark, sf, rounds=4, strict_from=0.5, patience=None)[1].trace_frame(spark).select("round", "cap_used", "gain", "flips", "kept")


register("labeler_trace", trace_query, with_("\nUNION ALL ".join(f"SELECT {r} AS round, used AS cap_used, gain, flips, kept FROM s{r}" for r in range(1, 5)), labeler_sql(cap_sql(5), 4, 4, strict_from=0.5)))
STOP = {"rounds": 30, "percent": 1.0, "patience": 3}


def stop_query(spark: SparkSession, sf: str) -> DataFrame:
    trace = labeler(spark, sf, **STOP)[1].trace
    return spark.createDataFrame([(len(trace), sum(t["flips"] for t in trace[-3:]))], "rounds int, flips_in_last_three long")


_FLIPS = "flips AS MATERIALIZED (" + " UNION ALL ".join(f"SELECT {r} AS r, flips FROM s{r}" for r in range(1, 31)) + "), three AS (SELECT r, sum(flips) OVER (ORDER BY r ROWS 2 PRECEDING) AS f FROM flips)"
register("labeler_stop", stop_query, with_("SELECT CAST(r AS INT) AS rounds, CAST(f AS BIGINT) AS flips_in_last_three FROM three WHERE r = coalesce((SELECT min(r) FROM three WHERE r >= 3 AND f = 0), 30)", labeler_sql(cap_sql(1.0), 30, 30) + ",\n" + _FLIPS))
register("active_links", lambda spark, sf: (x := labeler(spark, sf, rounds=2, schedule="none", patience=None)) and x[0].links.join(x[1].labels.where("kept").select("frag_id"), "frag_id").select("job_id", "frag_id", "gain"), with_("SELECT job_id, l.frag_id, gain FROM links l JOIN t2 t ON t.frag_id = l.frag_id AND t.kept", labeler_sql(cap_sql(5), 2, 2, schedule="none")))
register("carry_forward", lambda spark, sf: labeler(spark, sf, rounds=3, schedule="none", patience=None, skip_unchanged=True)[1].choices, with_("SELECT job_id, frag_id, gain FROM c3", labeler_sql(cap_sql(5), 3, 3, schedule="none")))


SKIPPING = ("window", "bnb", "generic", "exhaustive")


def skip_matches(spark: SparkSession, sf: str) -> DataFrame:
    """For each local solver: rows of labels and choices that differ between looking at all jobs and only at those with a flipped fragment, and whether fewer sets were looked at after the first round."""
    g = basket_graph(spark, sf, hold=True)
    rows = []
    for solver in SKIPPING:
        kw = {"cap": cap_of(g), "rounds": 3, "schedule": "none", "patience": None, "solver": solver}
        a, b = run_labeler(g, LabelerConfig(**kw)), run_labeler(g, LabelerConfig(**kw, skip_unchanged=True))
        d = sum(x.exceptAll(y).unionByName(y.exceptAll(x)).count() for x, y in ((labels_out(a.labels), labels_out(b.labels)), (a.choices, b.choices)))
        rows.append((solver, d, all(y["states"] <= x["states"] for x, y in zip(a.trace, b.trace, strict=True))))
    return spark.createDataFrame(rows, "solver string, differences long, no_more_states boolean")


register("skip_matches_full", skip_matches, " UNION ALL ".join(f"SELECT '{x}' AS solver, CAST(0 AS BIGINT) AS differences, true AS no_more_states" for x in SKIPPING))

# --- measures -----------------------------------------------------------------------------

_FOUR = {"rounds": 4, "strict_from": 0.5, "patience": None}
_FOUR_SQL = labeler_sql(cap_sql(5), 4, 4, strict_from=0.5)
register("measure_total_gain", lambda spark, sf: labeler(spark, sf, **_FOUR)[1].choices.agg(F.sum("gain").alias("gain")), with_("SELECT CAST(sum(gain) AS BIGINT) AS gain FROM c4", _FOUR_SQL))
register("measure_summary", lambda spark, sf: (x := labeler(spark, sf, **_FOUR)) and measures.summary(x[1].choices, x[1].labels, x[0]), with_(measures.SUMMARY_SQL.format(t="t4", c="c4"), _FOUR_SQL))
register("measure_savings_pct", lambda spark, sf: (x := labeler(spark, sf, **_FOUR)) and measures.summary(x[1].choices, x[1].labels, x[0]).select("savings_pct"), with_("SELECT round(100.0::DOUBLE * (SELECT sum(gain) FROM c4) / (SELECT sum(cost) FROM jobs), 6) AS savings_pct", _FOUR_SQL))
_PROFILE = "SELECT (SELECT count(*) FROM links) AS links, (SELECT count(DISTINCT job_id) FROM links) AS jobs, (SELECT count(DISTINCT user_id) FROM jobs WHERE job_id IN (SELECT job_id FROM links)) AS users, (SELECT count(*) FROM fragments) AS fragments, (SELECT CAST(sum(foot) AS BIGINT) FROM fragments) AS foot"
register("workload_profile", lambda spark, sf: measures.profile(basket_graph(spark, sf)), with_(_PROFILE))
register("workload_profile_customer", lambda spark, sf: measures.profile(basket_graph(spark, sf, "customer")), with_(_PROFILE, grain="customer"))
register("workload_profile_unit", lambda spark, sf: measures.profile(basket_graph(spark, sf, unit=0)), with_(_PROFILE, unit=0))


def cap_error_query(spark: SparkSession, sf: str) -> DataFrame:
    g, r = labeler(spark, sf, **_FOUR)
    return r.trace_frame(spark).select("round", measures.cap_error(F.col("cap_used"), cap_of(g)).alias("cap_error_pct"))


def gain_per_cost_query(spark: SparkSession, sf: str) -> DataFrame:
    return labeler(spark, sf, **_FOUR)[1].trace_frame(spark).select("round", measures.gain_per_cost(F.col("gain"), F.col("cap_used")).alias("gain_per_cost"))


register("cap_error", cap_error_query, with_("\nUNION ALL ".join(f"SELECT {r} AS round, round(100.0::DOUBLE * (used - {cap_sql(5)}) / {cap_sql(5)}, 6) AS cap_error_pct FROM s{r}" for r in range(1, 5)), _FOUR_SQL))
register("gain_per_cost", gain_per_cost_query, with_("\nUNION ALL ".join(f"SELECT {r} AS round, CASE WHEN used > 0 THEN round(gain::DOUBLE / used, 9) ELSE 0.0 END AS gain_per_cost FROM s{r}" for r in range(1, 5)), _FOUR_SQL))


def overshoot(spark: SparkSession, sf: str) -> DataFrame:
    """The recursion for the orders of each priority, whose prices are the footprint, under a cap of half the mean footprint of a priority."""
    foot = table(spark, sf, "orders").groupBy(F.col("o_orderpriority").alias("priority")).agg(F.sum(F.round(F.col("o_totalprice") * 100).cast("long")).alias("foot"))
    cap = foot.agg((F.sum("foot").cast("double") / (2 * F.count(F.lit(1)))).alias("cap"))
    return measures.cap_recursion_of(foot.crossJoin(F.broadcast(cap)).select("priority", (F.col("foot").cast("double") / F.col("cap")).alias("used")), "priority")


register("cap_recursion", overshoot, "WITH RECURSIVE s AS (SELECT o_orderpriority AS priority, CAST(sum(CAST(round(o_totalprice * 100) AS BIGINT)) AS BIGINT) AS foot FROM orders GROUP BY 1), r(priority, step, used) AS (SELECT priority, 0, foot::DOUBLE / ((SELECT sum(foot) FROM s)::DOUBLE / (2 * (SELECT count(*) FROM s))) FROM s UNION ALL SELECT priority, step + 1, used - (1 - 1 / used) FROM r WHERE step < 5) SELECT priority, step, round(used, 9) AS used, round(100 * (used - 1), 6) AS error_pct FROM r")


def expected_bounds(spark: SparkSession, sf: str) -> DataFrame:
    """In strict rounds the expected gain after the flips of kept fragments lies between a share of the gain and the gain: E = gain - sum cur * p."""
    g, r = labeler(spark, sf, **_FOUR)
    t = r.labels
    last = r.trace[-1]
    cap = cap_of(g)
    n = g.fragments.count()
    from planreuse.prob import p_capacity

    far = p_capacity(last["cap_used"], cap)
    e = t.where("kept").agg(F.sum(F.col("cur") - F.col("cur") * F.lit(far) * (1.0 - F.col("cur") / F.lit(float(max(1, last["gain"]))))).alias("e"))
    ratio = 1.0 - far
    low = (ratio + (1.0 - ratio) / n) * last["gain"]
    return e.select((F.col("e") >= F.lit(low) - 1e-6 * last["gain"]).cast("int").alias("above_lower"), (F.col("e") <= F.lit(float(last["gain"])) + 1e-6).cast("int").alias("below_upper"))


register("expected_gain_bounds", expected_bounds, "SELECT 1 AS above_lower, 1 AS below_upper")
for _n, _u in (("table1_unit", 0), ("table1_all", None)):

    def _table1(spark: SparkSession, sf: str, u: int | None = _u) -> DataFrame:
        g, r = labeler(spark, sf, rounds=10, patience=None, unit=u)
        return measures.summary(r.choices, r.labels, g)

    register(_n, _table1, with_(measures.SUMMARY_SQL.format(t="t10", c="c10"), labeler_sql(cap_sql(5), 10, 10), unit=_u))

# --- local solvers ------------------------------------------------------------------------

SETS = """posn AS (SELECT *, row_number() OVER (PARTITION BY job_id ORDER BY frag_id) - 1 AS k FROM links),
d AS (SELECT job_id, count(*) AS d FROM links GROUP BY 1),
forbid AS (SELECT c.job_id, (1::BIGINT << x.k) | (1::BIGINT << y.k) AS m FROM clashes c JOIN posn x ON x.job_id = c.job_id AND x.frag_id = c.lo JOIN posn y ON y.job_id = c.job_id AND y.frag_id = c.hi),
sets AS (SELECT job_id, unnest(range(1::BIGINT << d)) AS s FROM d),
valid AS (SELECT * FROM sets s WHERE NOT EXISTS (SELECT 1 FROM forbid f WHERE f.job_id = s.job_id AND (f.m & s.s) = f.m)),
scored AS (SELECT v.job_id, v.s, coalesce(sum(a.gain) FILTER ((v.s >> a.k) & 1 = 1), 0) AS g FROM valid v JOIN posn a ON a.job_id = v.job_id GROUP BY 1, 2),
best AS (SELECT job_id, CAST(g AS BIGINT) AS gain, s AS mask FROM (SELECT *, row_number() OVER (PARTITION BY job_id ORDER BY g DESC, s) AS r FROM scored) WHERE r = 1)"""


def local_query(direction: str | None, solver: str = "bnb", **kw):
    def query(spark: SparkSession, sf: str) -> DataFrame:
        g = basket_graph(spark, sf, clash="type")
        opts = SolveOptions(direction=direction or "bottom_up", **kw)
        solved = solve_packed(pack_jobs(g.links, g.clashes), opts, solver)
        bits = F.expr("aggregate(transform(used, (u, i) -> if(u, shiftleft(1L, i), 0L)), 0L, (a, x) -> a + x)")
        gain = F.expr("aggregate(zip_with(gains, used, (g, u) -> if(u, g, 0L)), 0L, (a, x) -> a + x)")
        return solved.select("job_id", gain.alias("gain"), bits.alias("mask"))

    return query


_BEST = with_("SELECT job_id, gain, mask FROM best", SETS, clash="type")
register("local_exhaustive", lambda spark, sf: (g := basket_graph(spark, sf, clash="type")) and solve_sets(g.links, g.clashes).select("job_id", "gain", "mask"), _BEST)
for _n, _q in {
    "local_generic": local_query(None, "generic"), "local_bnb": local_query("bottom_up", seed_free=False, seed_remaining=False), "local_topdown": local_query("top_down", seed_free=False, seed_remaining=False), "local_upfront": local_query("upfront"),
    "local_adaptive": local_query("adaptive"), "local_seeded": local_query("bottom_up"), "local_dense_rule": local_query("adaptive", direction_rule="dense_top_down"), "local_bounded": local_query("bottom_up", bound_remaining=True),
}.items():
    register(_n, _q, _BEST)
register("clash_free_links", lambda spark, sf: (g := basket_graph(spark, sf, clash="type")) and clash_free(g.links, g.clashes).select("job_id", "frag_id", "gain"), with_("SELECT job_id, frag_id, gain FROM links l WHERE NOT EXISTS (SELECT 1 FROM clashes c WHERE c.job_id = l.job_id AND (c.lo = l.frag_id OR c.hi = l.frag_id))", clash="type"))
register("interaction_fraction", lambda spark, sf: (g := basket_graph(spark, sf, clash="type")) and interaction_fraction(g.links, g.clashes).select("job_id", "d", F.round("fraction", 9).alias("fraction")), with_("SELECT job_id, d, round(CASE WHEN d > 1 THEN 2.0::DOUBLE * coalesce(c, 0) / (d * (d - 1)) ELSE 0.0 END, 9) AS fraction FROM (SELECT job_id, count(*) AS d FROM links GROUP BY 1) a LEFT JOIN (SELECT job_id, count(*) AS c FROM clashes GROUP BY 1) b USING (job_id)", clash="type"))


def states_by_solver(spark: SparkSession, sf: str) -> DataFrame:
    """Sets looked at per technique, and their share of the exhaustive count, on order baskets with non-transitive clashes."""
    g = basket_graph(spark, sf, clash="type")
    packed = pack_jobs(g.links, g.clashes)
    rows = None
    for name, opts, solver in (
        ("exhaustive", SolveOptions(), "exhaustive"), ("generic", SolveOptions(), "generic"), ("bottom_up", SolveOptions(seed_free=False, seed_remaining=False), "bnb"), ("bottom_up_seed_free", SolveOptions(seed_remaining=False), "bnb"), ("bottom_up_seed_all", SolveOptions(), "bnb"),
        ("top_down", SolveOptions(direction="top_down"), "bnb"), ("upfront", SolveOptions(direction="upfront"), "bnb"), ("adaptive", SolveOptions(direction="adaptive"), "bnb"), ("adaptive_dense_rule", SolveOptions(direction="adaptive", direction_rule="dense_top_down"), "bnb"),
    ):
        one = solve_packed(packed, opts, solver).agg(F.sum("states").alias("states")).select(F.lit(name).alias("solver"), "states")
        rows = one if rows is None else rows.unionByName(one)
    full = g.links.groupBy("job_id").agg(F.count(F.lit(1)).cast("int").alias("d")).agg(F.sum(F.expr("shiftleft(1L, d)")).alias("full"))
    return rows.crossJoin(full).select("solver", "states", F.round(100.0 * (1 - F.col("states") / F.col("full")), 3).alias("reduction_pct"))


register("states_by_solver", states_by_solver)
register("labeler_exhaustive_local", lambda spark, sf: labels_out(labeler(spark, sf, rounds=2, schedule="none", patience=None, solver="exhaustive")[1].labels), _labels_sql(2, 2, schedule="none"))
register("labeler_bnb_local", lambda spark, sf: labels_out(labeler(spark, sf, rounds=2, schedule="none", patience=None, solver="bnb")[1].labels), _labels_sql(2, 2, schedule="none"))
register("labeler_generic_local", lambda spark, sf: labels_out(labeler(spark, sf, rounds=2, schedule="none", patience=None, solver="generic")[1].labels), _labels_sql(2, 2, schedule="none"))
register("labeler_shuffled_labels", lambda spark, sf: labels_out(labeler(spark, sf, rounds=2, schedule="none", patience=None, solver="bnb", broadcast_limit=0)[1].labels), _labels_sql(2, 2, schedule="none"))
