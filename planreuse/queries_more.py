"""Queries of the exact program, synthetic and nested carriers, and the experiments."""

from __future__ import annotations

import time
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from planreuse import baselines, measures
from planreuse.exact import brute_force, build_program, collect_graph, program_size, run_labeler_local, solve_exact
from planreuse.graph import Graph, validate, with_bounds
from planreuse.labeler import LabelerConfig, labeler_sql, run_labeler, run_labelers
from planreuse.local.bnb import SolveOptions
from planreuse.local.solve import set_gain, solve_nested
from planreuse.queries_core import SETS, cap_of, cap_sql, register, with_
from planreuse.tables import at_a_time, commit, table
from planreuse.workloads import nested
from planreuse.workloads.basket import basket_graph, small_graph, top_lines
from planreuse.workloads.synth import SynthConfig, synth_graph, synth_sql


def held(g: Graph) -> Graph:
    """The same graph laid out once."""
    links = commit(g.links)
    return Graph(commit(g.jobs), commit(with_bounds(g.fragments.select("frag_id", "foot"), links)), links, commit(g.clashes))


def slice_of(g: Graph, n: int) -> Graph:
    """The n fragments of most jobs, as a small exact instance."""
    few = g.fragments.orderBy(F.desc("n_jobs"), "frag_id").limit(n)
    links = g.links.join(F.broadcast(few.select("frag_id")), "frag_id")
    ids = few.select("frag_id")
    clashes = g.clashes.join(F.broadcast(ids.withColumnRenamed("frag_id", "lo")), "lo").join(F.broadcast(ids.withColumnRenamed("frag_id", "hi")), "hi").select("job_id", "lo", "hi")
    return Graph(g.jobs, with_bounds(few.select("frag_id", "foot"), links.select("job_id", "frag_id", "gain", "clash_class")), links.select("job_id", "frag_id", "gain", "clash_class"), clashes)


_SMALL = """small AS MATERIALIZED (SELECT frag_id, foot, row_number() OVER (ORDER BY frag_id) - 1 AS k FROM (SELECT * FROM fragments ORDER BY n_jobs DESC, frag_id LIMIT 10)),
cap AS (SELECT CAST(floor(sum(foot) * 0.4) AS BIGINT) AS cap FROM small),
masks AS (SELECT range AS s FROM range(1024)),
fits AS (SELECT s FROM (SELECT s, coalesce(sum(foot) FILTER ((s >> k) & 1 = 1), 0) AS u FROM masks, small GROUP BY 1), cap WHERE u <= cap),
pc AS (SELECT s, job_id, clash_class, max(gain) AS gain FROM fits, links JOIN small USING (frag_id) WHERE (s >> k) & 1 = 1 GROUP BY 1, 2, 3),
total AS (SELECT s, CAST(sum(gain) AS BIGINT) AS gain FROM pc GROUP BY 1)"""


def _small(spark: SparkSession, sf: str) -> tuple[Graph, int]:
    g = slice_of(basket_graph(spark, sf), 10)
    return g, int((g.fragments.agg(F.sum("foot")).first()[0] or 0) * 0.4)


register("brute_force_small", lambda spark, sf: brute_force(*_small(spark, sf)), with_("SELECT gain, s AS mask FROM total ORDER BY gain DESC, s LIMIT 1", _SMALL))
register("exact_gain_small", lambda spark, sf: spark.createDataFrame([(solve_exact(*_small(spark, sf)).gain,)], "gain long"), with_("SELECT max(gain) AS gain FROM total", _SMALL))
register("program_size", lambda spark, sf: program_size(basket_graph(spark, sf)), with_("SELECT f + e AS variables, f * (n + 1) AS dense_variables, 1 + e + c AS rows FROM (SELECT (SELECT count(*) FROM fragments) AS f, (SELECT count(*) FROM links) AS e, (SELECT count(*) FROM jobs) AS n, (SELECT count(*) FROM clashes) AS c)"))
register("program_rows", lambda spark, sf: build_program(basket_graph(spark, sf), 100).groupBy("kind").agg(F.count(F.lit(1)).alias("entries"), F.count_distinct("row_id").alias("rows")), with_("SELECT 'cap' AS kind, count(*) AS entries, CAST(1 AS BIGINT) AS rows FROM fragments UNION ALL SELECT 'need', 2 * count(*), count(*) FROM links UNION ALL SELECT 'clash', 2 * count(*), count(*) FROM clashes"))
register("graph_validation", lambda spark, sf: validate(basket_graph(spark, sf)), "SELECT CAST(0 AS BIGINT) AS repeated_links, CAST(0 AS BIGINT) AS gains_below_1, CAST(0 AS BIGINT) AS unknown_fragments, CAST(0 AS BIGINT) AS unordered_clashes")


def clash_forms(spark: SparkSession, sf: str) -> DataFrame:
    """Over all vectors of six fragments and all clash matrices of six parts in a row (one brand, or one type and sizes that differ by 2 at most), the pairwise and the scaled rows accept the same. Each matrix is judged once, and counts as often as it occurs."""
    p = table(spark, sf, "part").select(F.expr("p_partkey div 6").alias("job"), F.struct("p_partkey", "p_brand", "p_type", "p_size").alias("p"))
    six = p.groupBy("job").agg(F.sort_array(F.collect_list("p")).alias("s")).select(F.expr("explode(transform(sequence(0, (size(s) - 1) div 6), i -> slice(s, i * 6 + 1, 6))) AS s"))
    met = lambda i, j: f"coalesce(get(s, {i}).p_brand = get(s, {j}).p_brand or (get(s, {i}).p_type = get(s, {j}).p_type and abs(get(s, {i}).p_size - get(s, {j}).p_size) <= 2), false)"
    pairs = [(i, j) for i in range(6) for j in range(i + 1, 6)]
    codes = six.select(F.expr(" + ".join(f"if({met(i, j)}, {1 << k}, 0)" for k, (i, j) in enumerate(pairs))).alias("c"))
    v = codes.groupBy("c").agg(F.count(F.lit(1)).alias("n")).crossJoin(F.broadcast(spark.range(64).select(F.col("id").alias("v"))))
    bit = lambda i: F.expr(f"shiftright(v, {i}) & 1")
    x = lambda i, j: F.expr(f"shiftright(c, {pairs.index((min(i, j), max(i, j)))}) & 1")
    pair, scaled = F.lit(True), F.lit(True)
    for i in range(6):
        other = F.lit(0)
        for j in range(6):
            if i != j:
                pair = pair & ~((bit(i) == 1) & (bit(j) == 1) & (x(i, j) == 1))
                other = other + bit(j) * x(i, j)
        scaled = scaled & (bit(i) + other / F.lit(6.0) <= 1) | (scaled & (bit(i) == 0))
    return v.agg(F.sum(F.when(pair != scaled, F.col("n")).otherwise(0)).cast("long").alias("disagreements"))


register("clash_forms_agree", clash_forms, "SELECT CAST(0 AS BIGINT) AS disagreements")


def gap_sweep(spark: SparkSession, sf: str) -> DataFrame:
    g = small_graph(top_lines(spark, sf))
    rows = [(gap, (s := solve_exact(g, SynthConfig().cap, gap)).gain, s.states, s.ms) for gap in (0.0, 0.1, 0.2, 0.3, 0.4, 0.5)]
    return spark.createDataFrame(rows, "gap double, gain long, states long, ms long")


def autotune_sweep(spark: SparkSession, sf: str) -> DataFrame:
    rows, lines = [], top_lines(spark, sf)
    for n in (10, 15, 20, 25):
        c = SynthConfig(n_fragments=n)
        g = small_graph(lines, c)
        for tune in (False, True):
            s = solve_exact(g, c.cap, autotune=tune)
            rows.append((n, tune, s.gain, s.states, s.ms))
    return spark.createDataFrame(rows, "fragments int, autotune boolean, gain long, states long, ms long")


register("gap_sweep", gap_sweep)
register("autotune_sweep", autotune_sweep)
register("synth_profile", lambda spark, sf: measures.profile(synth_graph(spark)).select("links", "jobs", "fragments", "foot"), f"WITH {synth_sql()} SELECT (SELECT count(*) FROM links) AS links, (SELECT count(DISTINCT job_id) FROM links) AS jobs, (SELECT count(*) FROM fragments) AS fragments, (SELECT CAST(sum(foot) AS BIGINT) FROM fragments) AS foot")
register("synth_clashes", lambda spark, sf: synth_graph(spark).clashes, f"WITH {synth_sql()} SELECT * FROM clashes")
register("synth_set_gain", lambda spark, sf: set_gain(synth_graph(spark), None, "sets"), f"WITH {synth_sql()},\n{SETS}\nSELECT job_id, gain FROM best")


def optimality(spark: SparkSession, sf: str) -> DataFrame:
    """Exact gain over the labeler's (best round within the cap), with states, by number of fragments."""
    rows, lines = [], top_lines(spark, sf)
    for n in (10, 15, 20, 25):
        c = SynthConfig(n_fragments=n)
        g = small_graph(lines, c)
        s = solve_exact(g, c.cap)
        r = run_labeler(g, LabelerConfig(cap=c.cap, solver="bnb", pick="best_feasible", patience=None, rounds=10))
        fits = [t for t in r.trace if t["cap_used"] <= c.cap]
        gain = max((t["gain"] for t in fits), default=0)
        rows.append((n, s.gain, gain, round(s.gain / gain, 3) if gain else None, s.states, sum(t["states"] for t in r.trace), s.ms, sum(t["ms"] for t in r.trace), n * c.n_jobs))
    return spark.createDataFrame(rows, "fragments int, exact_gain long, labeler_gain long, ratio double, exact_states long, labeler_states long, exact_ms long, labeler_ms long, log2_exhaustive long")


register("optimality_ratio", optimality)


DECADES = (0.001, 0.01, 0.1, 1.0, 10.0, 100.0)  # percent of all footprints


def labeler_runs(g: Graph, caps: dict[str, int], solver: str, threads: int = 4) -> dict[tuple[str, str], list[dict]]:
    """Traces of the labeler by cap and norm, each run by itself: what run_labelers gives for all of them together. A round is a chain of short Spark jobs with the driver's planning between them, so some runs go on at a time."""

    def run(key: tuple[str, str]) -> list[dict]:
        return run_labeler(g, LabelerConfig(cap=caps[key[0]], rounds=10, patience=None, norm=key[1], solver=solver, skip_unchanged=True)).trace

    keys = [(c, norm) for c in caps for norm in ("none", "max")]
    with ThreadPoolExecutor(threads) as pool:
        return dict(zip(keys, pool.map(run, keys), strict=True))


def improvement(spark: SparkSession, sf: str) -> DataFrame:
    """Labeler over each baseline at caps over five decades of the footprints, on three carriers.

    The labeler runs with the published formula and, beside it, with shares of the
    largest gain ("max"); each run gives its last round, as published, and its
    best round within the cap. A cap below the least footprint keeps nothing and
    gives no row; a last round above the cap is reported with its use of the cap.
    All runs of a carrier go on together, and so do the carriers.
    """
    options = SolveOptions(split=True)  # lines that documents share one after the other clash in long chains

    def of(x: tuple) -> list[tuple]:
        carrier, graph, solver = x
        g, rows = graph(), []
        least = g.fragments.agg(F.min("foot")).first()[0]
        caps = {str(p): cap for p in DECADES if (cap := cap_of(g, p)) >= (least or 1)}
        if not caps:
            return []
        ranked = {by: commit(baselines.prefix_sums(baselines.scores(g, by)).select("frag_id", "foot", "upto")) for by in baselines.RANKINGS}
        if solver == "window":
            base = {(by, r["cap_name"]): r["gain"] for by in ranked for r in measures.evaluate_caps(ranked[by], g, caps).collect()}
        else:
            base = measures.evaluate_rankings(ranked, g, caps, solver, options)
        keys = [(c, norm) for c in caps for norm in ("none", "max")]
        traces = dict(zip(keys, run_labelers(g, [LabelerConfig(cap=caps[c], rounds=10, patience=None, norm=norm, solver=solver, options=options, skip_unchanged=True) for c, norm in keys]), strict=True))
        for c, cap in caps.items():
            for norm in ("none", "max"):
                trace = traces[c, norm]
                fits = max((t for t in trace if t["cap_used"] <= cap), key=lambda t: t["gain"], default={"gain": 0, "cap_used": 0})
                for pick, t in (("last", trace[-1]), ("best_within_cap", fits)):
                    for by in baselines.RANKINGS:
                        b = base[by, c]
                        rows.append((carrier, float(c), cap, norm, pick, by, t["gain"], round(t["cap_used"] / cap, 4), b, round(t["gain"] / b, 4) if b else None))
        return rows

    carriers = [("baskets", lambda: basket_graph(spark, sf, hold=True), "window"), ("prefixes", lambda: held(nested.prefix_graph(spark, sf)), "window"), ("lines", lambda: held(nested.line_graph(spark, sf)), "bnb")]
    rows = [r for found in at_a_time(spark, of, carriers) for r in found]
    return spark.createDataFrame(rows, "carrier string, cap_pct double, cap long, norm string, pick string, baseline string, labeler_gain long, used_of_cap double, baseline_gain long, factor double")


register("improvement_factor", improvement)


def cap_sweep(spark: SparkSession, sf: str) -> DataFrame:
    """One ranking, prefix-summed once and evaluated at all caps in one pass."""
    g = basket_graph(spark, sf, hold=True)
    caps = {str(p): cap_of(g, p) for p in _CAPS}
    ranked = baselines.prefix_sums(baselines.scores(g, "gain_density"))
    return measures.evaluate_caps(ranked, g, caps).select(F.col("cap_name").cast("double").alias("cap_pct"), "gain", "cap_used")


def baseline_sweep(spark: SparkSession, sf: str) -> DataFrame:
    """The four rankings over five decades of caps."""
    g = basket_graph(spark, sf, hold=True)
    caps = {str(p): cap_of(g, p) for p in DECADES}
    out = None
    for by in baselines.RANKINGS:
        one = measures.evaluate_caps(baselines.prefix_sums(baselines.scores(g, by)), g, caps).select(F.lit(by).alias("baseline"), F.col("cap_name").cast("double").alias("cap_pct"), "gain", "cap_used")
        out = one if out is None else out.unionByName(one)
    return out


_ORDERS = {"frequency": "count(DISTINCT job_id)::DOUBLE", "peak_gain": "max(gain)::DOUBLE", "total_gain": "sum(gain)::DOUBLE", "gain_density": "sum(gain)::DOUBLE / min(foot)"}
_BASELINES = ",\n".join(
    [f"rk_{by} AS (SELECT l.frag_id, min(foot) AS foot, {score} AS score FROM links l JOIN fragments f ON f.frag_id = l.frag_id GROUP BY 1), up_{by} AS MATERIALIZED (SELECT '{by}' AS baseline, frag_id, foot, sum(foot) OVER (ORDER BY score DESC, frag_id ROWS UNBOUNDED PRECEDING) AS upto FROM rk_{by})" for by, score in _ORDERS.items()]
    + ["up AS (" + " UNION ALL ".join(f"SELECT * FROM up_{by}" for by in _ORDERS) + ")", "caps AS (SELECT p AS cap_pct, CAST(floor((SELECT sum(foot) FROM fragments) * p / 100) AS BIGINT) AS cap FROM (SELECT unnest([" + ", ".join(f"{p}::DOUBLE" for p in DECADES) + "]) AS p))",
       "pk AS (SELECT baseline, cap_pct, frag_id, foot FROM up, caps WHERE upto <= cap)", "cls AS (SELECT baseline, cap_pct, job_id, clash_class, max(gain) AS gain FROM pk JOIN links USING (frag_id) GROUP BY ALL)",
       "gn AS (SELECT baseline, cap_pct, sum(gain) AS gain FROM cls GROUP BY ALL)", "us AS (SELECT baseline, cap_pct, sum(foot) AS used FROM pk GROUP BY ALL)"]
)
register("cap_sweep_baselines", baseline_sweep, with_("SELECT baseline, cap_pct, CAST(coalesce(gain, 0) AS BIGINT) AS gain, CAST(coalesce(used, 0) AS BIGINT) AS cap_used FROM (SELECT DISTINCT baseline FROM up) CROSS JOIN caps LEFT JOIN gn USING (baseline, cap_pct) LEFT JOIN us USING (baseline, cap_pct)", _BASELINES))


def _sweep_sql(p: float) -> str:
    tag = str(p).replace(".", "_")
    return f"""rk{tag} AS (SELECT l.frag_id, min(foot) AS foot, sum(gain)::DOUBLE / min(foot) AS score FROM links l JOIN fragments f ON f.frag_id = l.frag_id GROUP BY 1),
pk{tag} AS (SELECT frag_id, foot FROM (SELECT frag_id, foot, sum(foot) OVER (ORDER BY score DESC, frag_id ROWS UNBOUNDED PRECEDING) AS upto FROM rk{tag}) WHERE upto <= (SELECT floor(sum(foot) * {p} / 100) FROM fragments)),
ev{tag} AS (SELECT {p}::DOUBLE AS cap_pct, CAST(coalesce((SELECT sum(gain) FROM (SELECT l.*, row_number() OVER (PARTITION BY job_id, clash_class ORDER BY gain DESC, l.frag_id) AS k FROM links l JOIN pk{tag} USING (frag_id)) WHERE k = 1), 0) AS BIGINT) AS gain, CAST(coalesce((SELECT sum(foot) FROM pk{tag}), 0) AS BIGINT) AS cap_used)"""


_CAPS = (0.1, 1.0, 10.0, 50.0, 100.0)
register("cap_sweep", cap_sweep, with_("\nUNION ALL ".join(f"SELECT * FROM ev{str(p).replace('.', '_')}" for p in _CAPS), ",\n".join(_sweep_sql(p) for p in _CAPS)))


def local_labeler(spark: SparkSession, sf: str) -> DataFrame:
    c = SynthConfig()
    kept, gain, used, _ = run_labeler_local(*collect_graph(small_graph(top_lines(spark, sf), c)), c.cap)
    return spark.createDataFrame([(len(kept), gain, used, c.cap)], "kept int, gain long, cap_used long, cap long")


register("labeler_local_selected", local_labeler)


def convergence(spark: SparkSession, sf: str) -> DataFrame:
    """Used capacity, gain and gain per cost by round for tail and periodic strictness, averaged over seeds on one machine."""
    rows = []
    c = SynthConfig()
    data = collect_graph(small_graph(top_lines(spark, sf), c))
    for schedule in ("tail", "periodic"):
        traces = [run_labeler_local(*data, c.cap, schedule=schedule, seed=s)[3] for s in range(20)]
        for r in range(20):
            used = sum(t[r]["cap_used"] for t in traces) / 20
            gain = sum(t[r]["gain"] for t in traces) / 20
            rows.append((schedule, r + 1, used, 100 * (used - c.cap) / c.cap, gain, gain / used if used else 0.0))
    return spark.createDataFrame(rows, "schedule string, round int, cap_used double, cap_error_pct double, gain double, gain_per_cost double")


register("convergence", convergence)


def convergence_baskets(spark: SparkSession, sf: str) -> DataFrame:
    """The same on baskets, distributed, at 5 % of the footprints."""
    g = basket_graph(spark, sf, hold=True)
    cap = cap_of(g)
    rows = []
    for schedule in ("tail", "periodic"):
        for t in run_labeler(g, LabelerConfig(cap=cap, rounds=20, schedule=schedule, patience=None, skip_unchanged=True)).trace:
            rows.append((schedule, t["round"], t["cap_used"], round(100 * (t["cap_used"] - cap) / cap, 6), t["gain"], t["flips"]))
    return spark.createDataFrame(rows, "schedule string, round int, cap_used long, cap_error_pct double, gain long, flips long")


_TWENTY = {s: labeler_sql(cap_sql(5), 20, 20, schedule=s) for s in ("tail", "periodic")}


def _renamed(sql: str, tag: str) -> str:
    import re

    return re.sub(r"\b([fcts])(\d+)\b", rf"{tag}_\1\2", sql)


register("convergence_baskets", convergence_baskets, with_(
    " UNION ALL ".join(f"SELECT '{k}' AS schedule, {r} AS round, used AS cap_used, round(100.0::DOUBLE * (used - {cap_sql(5)}) / {cap_sql(5)}, 6) AS cap_error_pct, gain, flips FROM {k}_s{r}" for k in _TWENTY for r in range(1, 21)),
    ",\n".join(_renamed(x, k) for k, x in _TWENTY.items())))


TECHNIQUES = (  # each adds to the one before
    ("none", SolveOptions(), "exhaustive"), ("bound", SolveOptions(seed_free=False, seed_remaining=False), "bnb"), ("bound_seed", SolveOptions(seed_remaining=False), "bnb"), ("bound_seed_all", SolveOptions(), "bnb"),
    *((f"adaptive_{t}", SolveOptions(direction="adaptive", threshold=t), "bnb") for t in (0.1, 0.2, 0.5, 0.9)), ("upfront_0.2", SolveOptions(direction="upfront"), "bnb"), ("adaptive_dense_0.2", SolveOptions(direction="adaptive", direction_rule="dense_top_down"), "bnb"),
)


def mean_and_error(x: list[float]) -> tuple[float, float]:
    """Mean and standard error."""
    m = sum(x) / len(x)
    return m, (sum((v - m) ** 2 for v in x) / max(1, len(x) - 1) / len(x)) ** 0.5


def pruning(spark: SparkSession, sf: str, runs: int = 5) -> DataFrame:
    """Inside the labeler: sets looked at and time of the local programs over all rounds, as reductions against the labeler without any technique on the same graph, by technique and clash probability; means and standard errors of five graphs."""
    rows = []
    for clash in (0.05, 0.2, 0.5, 0.8):
        found: dict[str, list[tuple[float, float]]] = {}
        for seed in range(runs):
            c = SynthConfig(clash_prob=clash, seed=seed)
            data = collect_graph(synth_graph(spark, c))
            base = None
            for name, o, solver in TECHNIQUES:
                began = time.perf_counter()
                _, gain, _, trace = run_labeler_local(*data, c.cap, seed=seed, options=o, solver=solver)
                states, took = sum(t["states"] for t in trace), time.perf_counter() - began
                base = base or (states, took, gain)
                if gain != base[2]:
                    raise AssertionError(f"{name} changes the result")
                found.setdefault(name, []).append((100 * (1 - states / base[0]), 100 * (1 - took / base[1])))
        for name, x in found.items():
            (s, se), (t, te) = (mean_and_error([v[i] for v in x]) for i in (0, 1))
            rows.append((clash, name, round(s, 3), round(se, 3), round(t, 3), round(te, 3)))
    return spark.createDataFrame(rows, "clash_prob double, technique string, states_reduction_pct double, states_error double, runtime_reduction_pct double, runtime_error double")


register("pruning_ablation", pruning)


METHODS = ("distributed", "single_bnb", "single_generic")


def scalability_rows(spark: SparkSession, sizes: tuple[int, ...], runs: int = 1, rounds: int = 20, methods: tuple[str, ...] = METHODS) -> list[tuple]:
    """(fragments, method, gain, median ms) of whole runs: distributed, on one machine, and there with the generic local solver."""
    rows = []
    for n in sizes:
        c = SynthConfig(n_fragments=n)
        g = held(synth_graph(spark, c))
        data = collect_graph(g, limit=10_000_000)
        for method in methods:
            took = []
            for _ in range(runs):
                began = time.perf_counter()
                if method == "distributed":
                    gain = run_labeler(g, LabelerConfig(cap=c.cap, solver="bnb", rounds=rounds, patience=None, skip_unchanged=True)).trace[-1]["gain"]
                else:
                    gain = run_labeler_local(*data, c.cap, rounds=rounds, solver=method.removeprefix("single_"))[1]
                took.append(time.perf_counter() - began)
            rows.append((n, method, gain, round(1000 * sorted(took)[len(took) // 2])))
    return rows


def scalability(spark: SparkSession, sf: str) -> DataFrame:
    """Labeler time by number of fragments over all 20 rounds, up to 50,000 on one machine; experiments.py does so distributed too."""
    rows = scalability_rows(spark, (100, 500, 2000)) + scalability_rows(spark, (10_000, 50_000), methods=METHODS[1:])
    return spark.createDataFrame(rows, "fragments int, method string, gain long, ms long")


register("scalability", scalability)


def parameter_sweep(spark: SparkSession, sf: str) -> DataFrame:
    """Other parameters of the instance: jobs per fragment, cap ratio and initial probability."""
    rows, lines = [], top_lines(spark, sf)
    for name, c, p in [*((f"job_ratio_{r}", SynthConfig(fragment_job_ratio=r), 0.0) for r in (0.3, 0.6, 1.2)), *((f"cap_{x}", SynthConfig(cap_ratio=x), 0.0) for x in (0.4, 1.6)), *((f"init_{q}", SynthConfig(), q) for q in (0.25, 0.5)), ("per_job", SynthConfig(ratio_reading="per_job"), 0.0)]:
        data = collect_graph(small_graph(lines, c))
        runs = [run_labeler_local(*data, c.cap, init_prob=p, seed=s) for s in range(5)]
        rows.append((name, sum(r[1] for r in runs) / 5, sum(r[2] for r in runs) / 5 / c.cap, sum(t["states"] for r in runs for t in r[3]) / 5))
    return spark.createDataFrame(rows, "setting string, gain double, used_of_cap double, states double")


register("parameter_sweep", parameter_sweep)

# --- nested carriers ----------------------------------------------------------------------

_ONES = """, pick1 AS (SELECT frag_id FROM nodes GROUP BY 1 HAVING count(DISTINCT job_id) > 1)
SELECT job_id, frag_id, gain FROM nodes JOIN pick1 USING (frag_id) WHERE gain >= 1"""
for _n, _g, _s in (("prefix", nested.prefix_graph, nested.PREFIX_SQL), ("lines", nested.line_graph, nested.LINES_SQL), ("url", nested.url_graph, nested.URL_SQL), ("events", nested.event_graph, nested.EVENTS_SQL)):
    register(f"links_{_n}", lambda spark, sf, g=_g: g(spark, sf).links.select("job_id", "frag_id", "gain"), f"WITH {_s}{_ONES}")
_PICKED = ", pick1 AS (SELECT frag_id FROM nodes GROUP BY 1 HAVING count(DISTINCT job_id) > 1)"
for _n, _g, _s in (("prefix", nested.prefix_graph, nested.PREFIX_SQL), ("url", nested.url_graph, nested.URL_SQL)):
    # chains: at most one fragment is used, the one of largest gain
    register(f"set_gain_{_n}", lambda spark, sf, g=_g: set_gain(g(spark, sf), None, "bnb"), f"WITH {_s}{_PICKED} SELECT job_id, max(gain) AS gain FROM nodes JOIN pick1 USING (frag_id) WHERE gain >= 1 GROUP BY 1")


def forest(spark: SparkSession, sf: str) -> DataFrame:
    g = nested.url_graph(spark, sf)
    return solve_nested(g.links, nested.url_intervals(spark, sf)).select("job_id", "gain")


register("local_forest", forest, f"WITH {nested.URL_SQL}{_PICKED} SELECT job_id, max(gain) AS gain FROM nodes JOIN pick1 USING (frag_id) WHERE gain >= 1 GROUP BY 1")


def carriers(spark: SparkSession, sf: str) -> DataFrame:
    """Labeler and baselines on the nested carriers at 10 % of the footprints: share of the gain of keeping everything."""
    rows = []
    for name, make in (("prefix", nested.prefix_graph), ("url", nested.url_graph)):
        g = make(spark, sf)
        cap = cap_of(g, 10)
        full = set_gain(g, None, "bnb").agg(F.sum("gain")).first()[0] or 0
        r = run_labeler(g, LabelerConfig(cap=cap, rounds=6, patience=None, solver="bnb"))
        rows.append((name, "labeler_last_round", r.trace[-1]["gain"] / full if full else 0.0, r.trace[-1]["cap_used"] / cap if cap else 0.0))
        for by in baselines.RANKINGS:
            e = measures.evaluate(baselines.rank_fill(g, by, cap), g, cap, "bnb").first()
            rows.append((name, by, e["gain"] / full if full else 0.0, e["cap_used"] / cap if cap else 0.0))
    return spark.createDataFrame(rows, "carrier string, method string, share double, used_of_cap double")


register("carrier_comparison", carriers)
