"""The iterative labeler: a random flip of every fragment, then an exact small program per job.

Each round is a handful of DataFrame steps. Fragment labels are published to the
links, which lie by job (a broadcast of the kept ids while that is small, a semi
join beyond); jobs are solved where they lie; one aggregate brings the used gains
back to the fragments. Only the round's scalars reach the driver.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field, replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from planreuse.graph import Graph
from planreuse.local.bnb import SolveOptions
from planreuse.local.solve import pack_clashes, pack_links, solve_packed, solve_runs, solve_window
from planreuse.prob import State, flip_probability, is_strict, uniform
from planreuse.tables import commit


@dataclass(frozen=True)
class LabelerConfig:
    """cap: storage; rounds: hard stop; patience: quiet rounds before stopping early (None: never).

    solver: window (clashes are an equivalence), bnb, generic or exhaustive.
    pick: the last round, as published, or the best round within the cap.
    repair: none, or drop_lowest_density for a result within the cap.
    """

    cap: int
    rounds: int = 20
    schedule: str = "tail"
    strict_from: float = 0.8
    relax_every: int = 5
    init_prob: float = 0.0
    seed: int = 42
    norm: str = "none"
    solver: str = "window"
    options: SolveOptions = field(default_factory=SolveOptions)
    skip_unchanged: bool = False
    patience: int | None = 3
    pick: str = "last"
    repair: str = "none"
    checkpoint: str = "reliable"
    broadcast_limit: int = 1_000_000  # kept or flipped ids, 8 bytes each


@dataclass
class LabelerResult:
    labels: DataFrame  # frag_id, foot, best, kept, cur
    choices: DataFrame  # job_id, frag_id, gain of used links
    trace: list[dict]

    def trace_frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([tuple(t[c] for c in TRACE) for t in self.trace], "round int, cap_used long, gain long, flips long, kept long, states long, ms long")


TRACE = ("round", "cap_used", "gain", "flips", "kept", "states", "ms")


def init_labels(fragments: DataFrame, prob: float, seed: int) -> DataFrame:
    """Kept with a probability, by default none."""
    return fragments.select("frag_id", "foot", "best", (uniform(seed, "init", 0, F.col("frag_id")) < prob).alias("kept"), F.lit(0).cast("long").alias("cur"))


def label_vertices(labels: DataFrame, s: State, cfg: LabelerConfig, round_: int) -> DataFrame:
    """Flip every fragment against the scalars of the round before."""
    strict = is_strict(cfg.schedule, round_, cfg.rounds, cfg.strict_from, cfg.relax_every)
    flip = uniform(cfg.seed, "flip", round_, F.col("frag_id")) < flip_probability(s, strict, cfg.norm)
    return labels.withColumn("flip", flip).withColumn("kept", F.col("kept") != F.col("flip"))


def active_links(links: DataFrame, labels: DataFrame, small: bool = False) -> DataFrame:
    """Links with positive gain to kept fragments; small says that the caller has counted few enough kept ids to broadcast them."""
    kept = labels.where("kept").select("frag_id")
    return links.where("gain > 0").join(F.broadcast(kept) if small else kept, "frag_id", "left_semi")


class _LinkSolver:
    """Label links for given fragment labels; links and clashes are laid out by job once per run, so that no round shuffles them."""

    def __init__(self, g: Graph, cfg: LabelerConfig):
        self.cfg = cfg
        self.links = commit(g.links.select("job_id", "frag_id", "gain", "clash_class").repartition("job_id"), cfg.checkpoint)
        self.clashes = commit(pack_clashes(g.clashes.repartition("job_id")), cfg.checkpoint) if cfg.solver != "window" else None
        self.before: DataFrame | None = None

    def solve(self, labels: DataFrame, every: bool = False) -> DataFrame:
        """(job_id, frag_id, gain, states) of the used links; states is counted on one link per job, and 0 for a job that was not looked at."""
        small = labels.where("kept").limit(self.cfg.broadcast_limit + 1).count() <= self.cfg.broadcast_limit
        active = active_links(self.links, labels, small)
        if not self.cfg.skip_unchanged or every:
            return self._solved(active)
        if self.before is None:
            used = self._solved(active)
        else:  # jobs without a flipped fragment keep their choices; jobs left without active fragments use nothing
            flipped = labels.where("flip").select("frag_id")
            few = labels.where("flip").limit(self.cfg.broadcast_limit + 1).count() <= self.cfg.broadcast_limit
            touched = self.links.join(F.broadcast(flipped) if few else flipped, "frag_id", "left_semi").select("job_id").distinct()
            used = carry_forward(self._solved(active.join(touched, "job_id", "left_semi")), touched, self.before.withColumn("states", F.lit(0).cast("long")))
        self.before = commit(used, self.cfg.checkpoint)
        return self.before

    def _solved(self, active: DataFrame) -> DataFrame:
        if self.cfg.solver == "window":
            return solve_window(active).where("used").select("job_id", "frag_id", "gain", F.lit(0).cast("long").alias("states"))
        solved = solve_packed(pack_links(active, self.clashes), self.cfg.options, self.cfg.solver)
        each = solved.select("job_id", "states", F.posexplode(F.filter(F.arrays_zip("frags", "gains", "used"), lambda z: z["used"])).alias("pos", "z"))
        return each.select("job_id", F.col("z.frags").alias("frag_id"), F.col("z.gains").alias("gain"), F.when(F.col("pos") == 0, F.col("states")).otherwise(F.lit(0)).alias("states"))


def carry_forward(solved: DataFrame, touched: DataFrame, before: DataFrame) -> DataFrame:
    """This round's choices of touched jobs, and the earlier ones of all other jobs."""
    return solved.unionByName(before.join(touched, "job_id", "left_anti"))


def run_labeler(g: Graph, cfg: LabelerConfig) -> LabelerResult:
    """Run to the round limit, or until `patience` rounds flip nothing."""
    solver = _LinkSolver(g, cfg)
    labels = commit(init_labels(g.fragments, cfg.init_prob, cfg.seed).withColumn("flip", F.col("kept")), cfg.checkpoint)
    first = labels.agg(F.sum("best").alias("b"), F.sum(F.when(F.col("kept"), F.col("foot"))).alias("u"), F.sum(F.col("kept").cast("long")).alias("k")).first()
    best = int(first["b"] or 0)
    s = State(int(first["u"] or 0), 0, best, cfg.cap, int(first["k"] or 0), 0)
    trace: list[dict] = []
    quiet, kept_rounds = 0, []
    if s.kept:  # start from the links that the initial labels allow
        labels, s, _ = _gather(labels, solver.solve(labels), s, cfg)
    for r in range(1, cfg.rounds + 1):
        began = time.time()
        flipped = commit(label_vertices(labels, s, cfg, r), cfg.checkpoint)
        labels, s, row = _gather(flipped, solver.solve(flipped), s, cfg)
        trace.append({"round": r, "cap_used": s.used, "gain": s.gain, "flips": row["flips"], "kept": s.kept, "states": row["states"], "ms": round(1000 * (time.time() - began))})
        if cfg.pick == "best_feasible":
            kept_rounds.append((s.gain if s.used <= cfg.cap else -1, -r, labels))
        quiet = quiet + 1 if not row["flips"] else 0
        if cfg.patience is not None and quiet >= cfg.patience:
            break
    if cfg.pick == "best_feasible" and kept_rounds:
        labels = max(kept_rounds, key=lambda x: x[:2])[2]
    if cfg.repair == "drop_lowest_density":
        labels = repaired(labels, cfg.cap)
    return LabelerResult(labels, solver.solve(labels, every=True).select("job_id", "frag_id", "gain"), trace)


def run_labelers(g: Graph, cfgs: list[LabelerConfig]) -> list[list[dict]]:
    """Traces (round, cap_used, gain, flips, kept) of runs that differ in cap, norm and schedule only: as run_labeler's, each with scalars and labels of its own, but a round of all runs is one chain of Spark jobs over the links."""
    one = cfgs[0]
    if len(cfgs) > 63 or any(replace(c, cap=one.cap, norm=one.norm, schedule=one.schedule) != one or (c.patience, c.init_prob, c.pick, c.repair) != (None, 0.0, "last", "none") for c in cfgs):
        raise ValueError("runs that go on together differ in cap, norm and schedule only, start with nothing kept, and go to the last round")
    at = range(len(cfgs))
    bit = lambda c, r: F.col(c).bitwiseAND(F.lit(1 << r)) != 0
    bits = lambda cols: reduce(lambda x, y: x.bitwiseOR(y), (F.when(c, F.lit(1 << r).cast("long")).otherwise(F.lit(0).cast("long")) for r, c in cols))
    links = commit(g.links.where("gain > 0").select("job_id", "frag_id", "gain", "clash_class").repartition("job_id"), one.checkpoint)
    clashes = commit(pack_clashes(g.clashes.repartition("job_id")), one.checkpoint) if one.solver != "window" else None
    labels = commit(g.fragments.select("frag_id", "foot", "best", F.lit(0).cast("long").alias("kept"), *(F.lit(0).cast("long").alias(f"cur{r}") for r in at)), one.checkpoint)
    n, best = labels.agg(F.count(F.lit(1)), F.sum("best")).first()
    states = [State(0, 0, int(best or 0), c.cap, 0, 0) for c in cfgs]
    traces: list[list[dict]] = [[] for _ in cfgs]
    for round_ in range(1, one.rounds + 1):
        drawn = labels.withColumn("u", uniform(one.seed, "flip", round_, F.col("frag_id"))).select("*", *(bit("kept", r).alias(f"k{r}") for r in at))
        strict = [is_strict(c.schedule, round_, c.rounds, c.strict_from, c.relax_every) for c in cfgs]
        flip = bits((r, F.col("u") < flip_probability(states[r], strict[r], c.norm, f"k{r}", f"cur{r}")) for r, c in enumerate(cfgs))
        flipped = commit(drawn.select("frag_id", "foot", "best", "kept", flip.alias("flip")).withColumn("kept", F.col("kept").bitwiseXOR(F.col("flip"))), one.checkpoint)
        kept = flipped.where("kept <> 0").select("frag_id", F.col("kept").alias("runs"))
        used = solve_runs(links.join(F.broadcast(kept) if n <= one.broadcast_limit else kept, "frag_id"), clashes, one.solver, one.options)
        gained = used.groupBy("frag_id").agg(*(F.sum(F.when(bit("used", r), F.col("gain"))).alias(f"got{r}") for r in at))
        labels = commit(flipped.join(gained, "frag_id", "left").select("frag_id", "foot", "best", "kept", "flip", *(F.coalesce(f"got{r}", F.lit(0)).cast("long").alias(f"cur{r}") for r in at)), one.checkpoint)
        zero = lambda x: F.coalesce(x, F.lit(0)).cast("long")
        sums = [(zero(F.sum(F.when(bit("kept", r), F.col("foot")))), zero(F.sum(f"cur{r}")), zero(F.sum(bit("flip", r).cast("long"))), zero(F.sum(bit("kept", r).cast("long"))), zero(F.max(f"cur{r}"))) for r in at]
        row = labels.agg(*(x.alias(f"x{i}") for i, x in enumerate(x for s in sums for x in s))).first()
        for r in at:
            cap_used, gain, flips, kept_, top = row[5 * r : 5 * r + 5]
            states[r] = State(cap_used, gain, states[r].best, cfgs[r].cap, kept_, top)
            traces[r].append({"round": round_, "cap_used": cap_used, "gain": gain, "flips": flips, "kept": kept_})
        labels = labels.drop("flip")
    return traces


def _gather(labels: DataFrame, used: DataFrame, s: State, cfg: LabelerConfig) -> tuple[DataFrame, State, dict]:
    """Bring used gains back to the fragments: the round's one shuffle of links, partially aggregated first."""
    gained = used.groupBy("frag_id").agg(F.sum("gain").alias("got"), F.sum("states").alias("states"))
    new = labels.drop("cur").join(gained, "frag_id", "left").select("frag_id", "foot", "best", "kept", "flip", F.coalesce("got", F.lit(0)).cast("long").alias("cur"), F.coalesce("states", F.lit(0)).alias("states"))
    new = commit(new, cfg.checkpoint)
    row = new.agg(
        F.coalesce(F.sum(F.when(F.col("kept"), F.col("foot"))), F.lit(0)).alias("used"), F.coalesce(F.sum("cur"), F.lit(0)).alias("gain"),
        F.coalesce(F.sum(F.col("flip").cast("long")), F.lit(0)).alias("flips"), F.coalesce(F.sum(F.col("kept").cast("long")), F.lit(0)).alias("kept"), F.coalesce(F.max("cur"), F.lit(0)).alias("top"), F.coalesce(F.sum("states"), F.lit(0)).alias("states"),
    ).first().asDict()
    return new.drop("states"), State(int(row["used"]), int(row["gain"]), s.best, s.cap, int(row["kept"]), int(row["top"])), row


def repaired(labels: DataFrame, cap: int) -> DataFrame:
    """Keep the densest kept fragments that fit the cap one after the other."""
    from planreuse.baselines import prefix_sums

    kept = labels.where("kept").withColumn("score", F.col("cur") / F.col("foot"))
    fits = prefix_sums(kept, "score").where(F.col("upto") <= cap).select("frag_id").withColumn("fits", F.lit(True))
    return labels.join(fits, "frag_id", "left").withColumn("kept", F.coalesce("fits", F.lit(False))).drop("fits")


def labeler_sql(cap: int, rounds: int, total_rounds: int | None = None, schedule: str = "tail", strict_from: float = 0.8, relax_every: int = 5, seed: int = 42, norm: str = "none", init_prob: float = 0.0) -> str:
    """The rounds unrolled as DuckDB common table expressions over links and fragments of an equivalence clash: t0..tN, s0..sN, c1..cN. cap is a number or a scalar expression of the CTE `cap`."""
    from planreuse.prob import flip_probability_sql, uniform_sql

    n = total_rounds or rounds
    draw0 = uniform_sql(seed, "init", 0, "frag_id")
    out = []
    for r in range(rounds + 1):
        if r:
            p = flip_probability_sql("s", "{cap}", is_strict(schedule, r, n, strict_from, relax_every), norm).replace("{cap}", str(cap))
            draw = f"({uniform_sql(seed, 'flip', r, 't.frag_id')} < {p})"
            first = f"SELECT t.frag_id, t.foot, t.best, t.kept <> {draw} AS kept, {draw} AS flip FROM t{r - 1} t, s{r - 1} s"
        else:  # what the initial labels allow
            first = f"SELECT frag_id, foot, best, {draw0} < {init_prob} AS kept, {draw0} < {init_prob} AS flip FROM fragments"
        out += [
            f"f{r} AS MATERIALIZED ({first})",
            f"c{r} AS MATERIALIZED (SELECT job_id, frag_id, gain FROM (SELECT l.*, row_number() OVER (PARTITION BY job_id, clash_class ORDER BY gain DESC, l.frag_id) AS k FROM links l JOIN f{r} f ON f.frag_id = l.frag_id AND f.kept) WHERE k = 1)",
            f"t{r} AS MATERIALIZED (SELECT f.frag_id, f.foot, f.best, f.kept, CAST(coalesce(g.got, 0) AS BIGINT) AS cur, f.flip FROM f{r} f LEFT JOIN (SELECT frag_id, sum(gain) AS got FROM c{r} GROUP BY 1) g ON g.frag_id = f.frag_id)",
            f"s{r} AS MATERIALIZED (SELECT CAST(coalesce(sum(foot) FILTER (kept), 0) AS BIGINT) AS used, CAST(coalesce(sum(cur), 0) AS BIGINT) AS gain, CAST(sum(best) AS BIGINT) AS best, count(*) FILTER (kept) AS kept, CAST(coalesce(max(cur), 0) AS BIGINT) AS top, count(*) FILTER (flip) AS flips FROM t{r})",
        ]
    return ",\n".join(out)
