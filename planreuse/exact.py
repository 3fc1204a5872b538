"""The global 0/1 program: its size, its constraint rows, and an exact solver for small graphs."""

from __future__ import annotations

import random
import time
from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from planreuse.graph import Graph
from planreuse.local.bnb import SolveOptions, solve_job


def build_program(g: Graph, cap: int, clash_form: str = "pairwise") -> DataFrame:
    """Sparse rows (row_id, kind, var, coef, rhs) of coef * var <= rhs, over kept:<fragment> and used:<job>:<fragment>.

    One cap row, a row per link that it needs its fragment, and clashes: a row per
    pair, or one row per link with the others scaled by the number of fragments.
    """
    kept = F.concat(F.lit("kept:"), F.col("frag_id").cast("string"))
    used = F.concat(F.lit("used:"), F.col("job_id").cast("string"), F.lit(":"), F.col("frag_id").cast("string"))
    row = lambda id_, kind, var, coef, rhs: (id_.alias("row_id"), F.lit(kind).alias("kind"), var.alias("var"), F.lit(coef).cast("double").alias("coef") if not hasattr(coef, "cast") else coef.cast("double").alias("coef"), F.lit(rhs).cast("double").alias("rhs"))
    out = g.fragments.select(*row(F.lit("cap"), "cap", kept, F.col("foot"), cap))
    need = F.concat(F.lit("need:"), used)
    out = out.unionByName(g.links.select(*row(need, "need", used, 1, 0))).unionByName(g.links.select(*row(need, "need", kept, -1, 0)))
    name = lambda c: F.concat(F.lit("used:"), F.col("job_id").cast("string"), F.lit(":"), F.col(c).cast("string"))
    if clash_form == "pairwise":
        pair = F.concat(F.lit("clash:"), F.col("job_id").cast("string"), F.lit(":"), F.col("lo").cast("string"), F.lit(":"), F.col("hi").cast("string"))
        return out.unionByName(g.clashes.select(*row(pair, "clash", name("lo"), 1, 1))).unionByName(g.clashes.select(*row(pair, "clash", name("hi"), 1, 1)))
    m = max(1, g.fragments.count())
    both = g.clashes.select("job_id", F.col("lo").alias("of"), F.col("hi").alias("other")).unionByName(g.clashes.select("job_id", F.col("hi").alias("of"), F.col("lo").alias("other")))
    id_ = F.concat(F.lit("clash:"), name("of"))
    own = both.select("job_id", "of").distinct().select(*row(id_, "clash", name("of"), 1, 1))
    return out.unionByName(own).unionByName(both.select(*row(id_, "clash", name("other"), 1 / m, 1)))


def program_size(g: Graph) -> DataFrame:
    """Variables and rows, with links only where there is one; dense counts what jobs times fragments would need."""
    n = g.jobs.agg(F.count(F.lit(1)).alias("jobs"))
    f = g.fragments.agg(F.count(F.lit(1)).alias("fragments"))
    e = g.links.agg(F.count(F.lit(1)).alias("links"))
    c = g.clashes.agg(F.count(F.lit(1)).alias("clashes"))
    return n.crossJoin(f).crossJoin(e).crossJoin(c).select((F.col("fragments") + F.col("links")).alias("variables"), (F.col("fragments") * (F.col("jobs") + 1)).alias("dense_variables"), (1 + F.col("links") + F.col("clashes")).alias("rows"))


@dataclass
class Solution:
    kept: list[int]
    gain: int
    bound: float
    states: int
    ms: int
    complete: bool = True


class ExactSolver:
    """Depth-first search over fragments with a fractional-knapsack bound on their best gains.

    gap: stop where no branch can be better than the best by more than this share.
    order: density, gain or foot decides which fragment is branched on first.
    """

    def __init__(self, foots: dict[int, int], links: list[tuple[int, int, int]], clashes: list[tuple[int, int, int]], cap: int, gap: float = 0.0, order: str = "density", node_limit: int | None = None, time_limit: float | None = None):
        best: dict[int, int] = {}
        for _, f, g in links:
            best[f] = best.get(f, 0) + g
        self.cap, self.gap, self.node_limit, self.time_limit = cap, gap, node_limit, time_limit
        # presolve: what exceeds the cap alone, or earns nothing, is never kept
        self.frags = [f for f in foots if foots[f] <= cap and best.get(f, 0) > 0]
        key = {"density": lambda f: (-best[f] / foots[f], f), "gain": lambda f: (-best[f], f), "foot": lambda f: (foots[f], f)}[order]
        self.frags.sort(key=key)
        self.foot, self.best = [foots[f] for f in self.frags], [best[f] for f in self.frags]
        at = {f: i for i, f in enumerate(self.frags)}
        jobs: dict[int, list[tuple[int, int]]] = {}
        for j, f, g in links:
            if f in at:
                jobs.setdefault(j, []).append((at[f], g))
        met: dict[int, set[tuple[int, int]]] = {}
        for j, a, b in clashes:
            if a in at and b in at:
                met.setdefault(j, set()).add((min(at[a], at[b]), max(at[a], at[b])))
        self.jobs = []
        self.of: list[list[int]] = [[] for _ in self.frags]
        for j in sorted(jobs):
            self.jobs.append((sorted(jobs[j]), met.get(j, set())))
            for i, _ in jobs[j]:
                self.of[i].append(len(self.jobs) - 1)
        self.memo: dict[tuple[int, int], int] = {}
        self.density = sorted(range(len(self.frags)), key=lambda i: -self.best[i] / self.foot[i])

    def job_gain(self, j: int, kept: int) -> int:
        own, met = self.jobs[j]
        active = [(i, g) for i, g in own if kept >> i & 1]
        mask = 0
        for i, _ in active:
            mask |= 1 << i
        if (j, mask) not in self.memo:
            pos = {i: k for k, (i, _) in enumerate(active)}
            clash = [0] * len(active)
            for a, b in met:
                if a in pos and b in pos:
                    clash[pos[a]] |= 1 << pos[b]
                    clash[pos[b]] |= 1 << pos[a]
            self.memo[j, mask] = solve_job([g for _, g in active], clash, SolveOptions())[1]
        return self.memo[j, mask]

    def total(self, kept: int) -> int:
        return sum(self.job_gain(j, kept) for j in range(len(self.jobs)))

    def _bound(self, k: int, gain: int, room: int) -> float:
        out = float(gain)
        for i in self.density:
            if i < k:
                continue
            if self.foot[i] <= room:
                room -= self.foot[i]
                out += self.best[i]
            else:
                return out + self.best[i] * room / self.foot[i]
        return out

    def solve(self) -> Solution:
        began, n = time.time(), len(self.frags)
        best, best_kept, states = 0, 0, 0
        # keeping more never lowers the gain, so a fragment's extra gain is at most its best case: (k, kept, gain, room)
        stack = [(0, 0, 0, self.cap)]
        complete = True
        top = self._bound(0, 0, self.cap)
        while stack:
            k, kept, gain, room = stack.pop()
            states += 1
            if gain > best:
                best, best_kept = gain, kept
            if (self.node_limit and states >= self.node_limit) or (self.time_limit and time.time() - began > self.time_limit):
                complete = False
                break
            if k == n or self._bound(k, gain, room) <= best * (1 + self.gap):
                continue
            stack.append((k + 1, kept, gain, room))
            if self.foot[k] <= room:
                more = kept | 1 << k
                gained = gain + sum(self.job_gain(j, more) - self.job_gain(j, kept) for j in self.of[k])
                stack.append((k + 1, more, gained, room - self.foot[k]))
        return Solution(sorted(self.frags[i] for i in range(n) if best_kept >> i & 1), best, top, states, round(1000 * (time.time() - began)), complete)


def collect_graph(g: Graph, limit: int = 2_000_000) -> tuple[dict[int, int], list[tuple[int, int, int]], list[tuple[int, int, int]]]:
    """A graph small enough for the driver; the number of links and clashes is checked first."""
    if g.links.count() + g.clashes.count() > limit:
        raise ValueError("too large for a single machine; use run_labeler")
    links = sorted((r[0], r[1], r[2]) for r in g.links.select("job_id", "frag_id", "gain").collect())
    clashes = sorted((r[0], r[1], r[2]) for r in g.clashes.select("job_id", "lo", "hi").collect())
    return {r[0]: r[1] for r in g.fragments.select("frag_id", "foot").collect()}, links, clashes


def solve_exact(g: Graph, cap: int, gap: float = 0.0, autotune: bool = False, **limits) -> Solution:
    """Exact selection; with autotune, branching orders are tried on a node budget first and the time includes that."""
    data = collect_graph(g)
    began, order = time.time(), "density"
    if autotune:
        tried = {o: ExactSolver(*data, cap, gap, o, node_limit=500).solve() for o in ("density", "gain", "foot")}
        order = max(tried, key=lambda o: (tried[o].complete, tried[o].gain, -tried[o].states))
    s = ExactSolver(*data, cap, gap, order, **limits).solve()
    s.ms = round(1000 * (time.time() - began))
    return s


def brute_force(g: Graph, cap: int) -> DataFrame:
    """The definition itself for up to 16 fragments: every kept subset within the cap, each job's best rewriting by classes: (kept mask, gain) of the best."""
    w = Window.orderBy("frag_id")  # at most 16 rows
    at = g.fragments.select("frag_id", "foot", (F.row_number().over(w) - 1).alias("k"))
    n = at.count()
    if n > 16:
        raise ValueError("at most 16 fragments")
    spark = g.links.sparkSession
    sets = spark.range(1 << n).withColumnRenamed("id", "s")
    in_ = F.expr("shiftright(s, k) & 1 = 1")
    fits = sets.join(F.broadcast(at), in_, "left").groupBy("s").agg(F.coalesce(F.sum("foot"), F.lit(0)).alias("used")).where(F.col("used") <= cap).select("s")
    chosen = fits.join(F.broadcast(g.links.join(at.select("frag_id", "k"), "frag_id")), in_)
    per_class = chosen.groupBy("s", "job_id", "clash_class").agg(F.max("gain").alias("gain"))
    return per_class.groupBy("s").agg(F.sum("gain").alias("gain")).agg(F.max(F.struct("gain", (-F.col("s")).alias("m"))).alias("b")).select(F.col("b.gain").alias("gain"), (-F.col("b.m")).alias("mask"))


def run_labeler_local(foots: dict[int, int], links: list[tuple[int, int, int]], clashes: list[tuple[int, int, int]], cap: int, rounds: int = 20, schedule: str = "tail", strict_from: float = 0.8, relax_every: int = 5, init_prob: float = 0.0, seed: int = 42, options: SolveOptions = SolveOptions(), solver: str = "bnb") -> tuple[list[int], int, int, list[dict]]:
    """The labeler on one machine: used capacity moves within a sweep, so later fragments see earlier flips. (kept, gain, used, trace)."""
    from planreuse.local.bnb import exhaustive, solve_generic
    from planreuse.prob import is_strict, p_capacity

    rng = random.Random(seed)
    frags = sorted(foots)
    best = dict.fromkeys(frags, 0)
    jobs: dict[int, list[tuple[int, int]]] = {}
    for j, f, g in links:
        best[f] += g
        jobs.setdefault(j, []).append((f, g))
    met: dict[int, set[tuple[int, int]]] = {}
    for j, a, b in clashes:
        met.setdefault(j, set()).add((a, b))
    total = sum(best.values())
    kept = {f: rng.random() < init_prob for f in frags}
    used = sum(foots[f] for f in frags if kept[f])
    cur, gain, trace = dict.fromkeys(frags, 0), 0, []
    for r in range(1, rounds + 1):
        began, flips, states = time.time(), 0, 0
        strict = is_strict(schedule, r, rounds, strict_from, relax_every)
        for f in frags:
            if kept[f]:
                p = 1 - (cur[f] / gain if gain else 0)
            elif strict and foots[f] > cap - used:
                p = 0.0
            else:
                p = min(1.0, (best[f] / foots[f]) / (total / cap)) if total else 0.0
            if rng.random() < p * p_capacity(used, cap):
                kept[f] = not kept[f]
                used += foots[f] if kept[f] else -foots[f]
                flips += 1
        cur, gain = dict.fromkeys(frags, 0), 0
        for j, own in jobs.items():
            active = [(f, g) for f, g in own if kept[f]]
            if not active:
                continue
            pos = {f: k for k, (f, _) in enumerate(active)}
            clash = [0] * len(active)
            for a, b in met.get(j, ()):
                if a in pos and b in pos:
                    clash[pos[a]] |= 1 << pos[b]
                    clash[pos[b]] |= 1 << pos[a]
            gains = [g for _, g in active]
            mask, got, n = solve_job(gains, clash, options) if solver == "bnb" else {"generic": solve_generic, "exhaustive": exhaustive}[solver](gains, clash)
            states += n
            gain += got
            for k, (f, g) in enumerate(active):
                if mask >> k & 1:
                    cur[f] += g
        trace.append({"round": r, "cap_used": used, "gain": gain, "flips": flips, "states": states, "ms": round(1000 * (time.time() - began))})
    return [f for f in frags if kept[f]], gain, used, trace
