"""Local solvers over all jobs at once."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, BooleanType, LongType, StructField, StructType

from planreuse.graph import Graph
from planreuse.local.bnb import SolveOptions, _bits, exhaustive, solve_forest, solve_generic, solve_job

SOLVERS = ("bnb", "generic", "exhaustive")


def pack_clashes(clashes: DataFrame) -> DataFrame:
    """(job_id, los, his)."""
    return clashes.groupBy("job_id").agg(F.collect_list(F.struct("lo", "hi")).alias("c")).select("job_id", F.col("c.lo").alias("los"), F.col("c.hi").alias("his"))


def pack_links(links: DataFrame, packed_clashes: DataFrame) -> DataFrame:
    """One record per job with links: frags and gains in order of frag id, and the job's clashing pairs."""
    own = links.groupBy("job_id").agg(F.sort_array(F.collect_list(F.struct("frag_id", "gain"))).alias("l"))
    none = F.array().cast("array<bigint>")
    return own.join(packed_clashes, "job_id", "left").select("job_id", F.col("l.frag_id").alias("frags"), F.col("l.gain").alias("gains"), F.coalesce("los", none).alias("los"), F.coalesce("his", none).alias("his"))


def pack_jobs(links: DataFrame, clashes: DataFrame) -> DataFrame:
    return pack_links(links, pack_clashes(clashes))


_RESULT = StructType([StructField("job_id", LongType()), StructField("frags", ArrayType(LongType())), StructField("gains", ArrayType(LongType())), StructField("used", ArrayType(BooleanType())), StructField("states", LongType())])


def solve_packed(packed: DataFrame, opts: SolveOptions = SolveOptions(), solver: str = "bnb") -> DataFrame:
    """(job_id, frags, gains, used, states) of each record; pairs that name other fragments do not count. No shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            jobs, frags_, gains_, used_, states_ = [], [], [], [], []
            for job, frags, gains, los, his in zip(*(b.column(i).to_pylist() for i in range(5)), strict=True):
                at = {f: k for k, f in enumerate(frags)}
                clash = [0] * len(frags)
                for lo, hi in zip(los, his, strict=True):
                    if lo in at and hi in at:
                        clash[at[lo]] |= 1 << at[hi]
                        clash[at[hi]] |= 1 << at[lo]
                mask, _, n = solve_job(gains, clash, opts) if solver == "bnb" else {"generic": solve_generic, "exhaustive": exhaustive}[solver](gains, clash)
                jobs.append(job)
                frags_.append(frags)
                gains_.append(gains)
                used_.append([bool(mask >> k & 1) for k in range(len(frags))])
                states_.append(n)
            yield pa.record_batch([pa.array(jobs, pa.int64()), pa.array(frags_, pa.list_(pa.int64())), pa.array(gains_, pa.list_(pa.int64())), pa.array(used_, pa.list_(pa.bool_())), pa.array(states_, pa.int64())], names=_RESULT.names)

    return packed.mapInArrow(run, _RESULT)


def solve_window_runs(active: DataFrame) -> DataFrame:
    """solve_window for many sets of kept fragments at once: bit r of `runs` says that set r has the link's fragment, and bit r of `used` that set r uses the link. One sort for all sets."""
    w = Window.partitionBy("job_id", "clash_class").orderBy(F.desc("gain"), "frag_id").rowsBetween(Window.unboundedPreceding, -1)
    before = F.coalesce(F.bit_or("runs").over(w), F.lit(0).cast("long"))
    return active.withColumn("used", F.col("runs").bitwiseAND(F.bitwise_not(before))).select("job_id", "frag_id", "gain", "used").where("used <> 0")


def solve_packed_runs(packed: DataFrame, opts: SolveOptions = SolveOptions()) -> DataFrame:
    """(job_id, frags, gains, used) of records with frags, gains, los and his as solve_packed takes them, and the `runs` of each fragment: bit r of used says that set r uses the fragment. A job is solved once for sets that hold the same of its fragments."""
    result = StructType([f for f in _RESULT if f.name in ("job_id", "frags", "gains")] + [StructField("used", ArrayType(LongType()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            jobs, frags_, gains_, used_ = [], [], [], []
            for job, frags, gains, runs, los, his in zip(*(b.column(i).to_pylist() for i in range(6)), strict=True):
                at = {f: k for k, f in enumerate(frags)}
                clash = [0] * len(frags)
                for lo, hi in zip(los, his, strict=True):
                    if lo in at and hi in at:
                        clash[at[lo]] |= 1 << at[hi]
                        clash[at[hi]] |= 1 << at[lo]
                same: dict[tuple[int, ...], int] = {}  # the sets that hold the same fragments of the job, by those fragments
                for r in range(max(runs).bit_length()):
                    if own := tuple(k for k, x in enumerate(runs) if x >> r & 1):
                        same[own] = same.get(own, 0) | 1 << r
                used = [0] * len(frags)
                for own, sets in same.items():
                    place = {k: n for n, k in enumerate(own)}
                    met = [sum(1 << place[o] for o in _bits(clash[k]) if o in place) for k in own]
                    mask, _, _ = solve_job([gains[k] for k in own], met, opts)
                    for k in own:
                        if mask >> place[k] & 1:
                            used[k] |= sets
                jobs.append(job)
                frags_.append(frags)
                gains_.append(gains)
                used_.append(used)
            yield pa.record_batch([pa.array(jobs, pa.int64()), pa.array(frags_, pa.list_(pa.int64())), pa.array(gains_, pa.list_(pa.int64())), pa.array(used_, pa.list_(pa.int64()))], names=result.names)

    return packed.mapInArrow(run, result)


def solve_runs(active: DataFrame, packed_clashes: DataFrame | None, solver: str = "window", opts: SolveOptions = SolveOptions()) -> DataFrame:
    """(job_id, frag_id, gain, used) of links (job_id, frag_id, gain, clash_class, runs) that any set uses."""
    if solver == "window":
        return solve_window_runs(active)
    if solver != "bnb":
        raise ValueError(solver)
    own = active.groupBy("job_id").agg(F.sort_array(F.collect_list(F.struct("frag_id", "gain", "runs"))).alias("l"))
    none = F.array().cast("array<bigint>")
    packed = own.join(packed_clashes, "job_id", "left").select("job_id", F.col("l.frag_id").alias("frags"), F.col("l.gain").alias("gains"), F.col("l.runs").alias("runs"), F.coalesce("los", none).alias("los"), F.coalesce("his", none).alias("his"))
    return unpack(solve_packed_runs(packed, opts)).where("used <> 0")


def unpack(solved: DataFrame) -> DataFrame:
    """(job_id, frag_id, gain, used)."""
    return solved.select("job_id", F.explode(F.arrays_zip("frags", "gains", "used")).alias("z")).select("job_id", F.col("z.frags").alias("frag_id"), F.col("z.gains").alias("gain"), F.col("z.used").alias("used"))


def solve_window(active: DataFrame) -> DataFrame:
    """Where clashes are an equivalence, the best of each class is the exact answer: one window, linear at any degree."""
    w = Window.partitionBy("job_id", "clash_class").orderBy(F.desc("gain"), "frag_id")
    return active.withColumn("used", F.row_number().over(w) == 1).select("job_id", "frag_id", "gain", "used")


def solve_sets(active: DataFrame, clashes: DataFrame, most: int = 20) -> DataFrame:
    """The power set of each job in relational form: (job_id, gain, mask, states). A job of more than `most` fragments raises an error when it is reached: 2**degree rows would be made of it."""
    w = Window.partitionBy("job_id").orderBy("frag_id")
    at = active.select("job_id", "frag_id", "gain", (F.row_number().over(w) - 1).alias("k"))
    d = at.groupBy("job_id").agg(F.count(F.lit(1)).cast("int").alias("d"), F.sort_array(F.collect_list(F.struct("k", "gain"))).alias("l"))
    lo = at.select("job_id", F.col("frag_id").alias("lo"), F.col("k").alias("k1"))
    hi = at.select("job_id", F.col("frag_id").alias("hi"), F.col("k").alias("k2"))
    met = clashes.join(lo, ["job_id", "lo"]).join(hi, ["job_id", "hi"]).groupBy("job_id").agg(F.collect_list(F.expr("shiftleft(1L, k1) | shiftleft(1L, k2)")).alias("masks"))
    d = d.withColumn("d", F.when(F.col("d") <= most, F.col("d")).otherwise(F.raise_error(F.concat(F.lit("too many fragments for a power set: "), F.col("d").cast("string"))).cast("int")))
    sets = d.join(met, "job_id", "left").select("job_id", "l", "masks", F.explode(F.expr("sequence(0L, shiftleft(1L, d) - 1)")).alias("s"))
    free = sets.where("not coalesce(exists(masks, m -> (m & s) = m), false)")
    gain = F.expr("aggregate(l, 0L, (a, x) -> a + if(shiftright(s, x.k) & 1 = 1, x.gain, 0L))")
    best = free.groupBy("job_id").agg(F.max(F.struct(gain.alias("gain"), (-F.col("s")).alias("m"))).alias("b"))
    return best.join(d.select("job_id", F.expr("shiftleft(1L, d)").alias("states")), "job_id").select("job_id", F.col("b.gain").alias("gain"), (-F.col("b.m")).alias("mask"), "states")


def solve_nested(active: DataFrame, intervals: DataFrame) -> DataFrame:
    """(job_id, gain, states) where clashes are nesting of the intervals (job_id, frag_id, pre, post)."""
    schema = StructType([StructField("job_id", LongType()), StructField("gain", LongType()), StructField("states", LongType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = [(job, *solve_forest([x["gain"] for x in l], [(x["pre"], x["post"]) for x in l])[1:]) for job, l in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True)]
            yield pa.record_batch([pa.array([r[i] for r in rows], pa.int64()) for i in range(3)], names=schema.names)

    packed = active.join(intervals, ["job_id", "frag_id"]).groupBy("job_id").agg(F.sort_array(F.collect_list(F.struct("frag_id", "gain", "pre", "post"))).alias("l"))
    return packed.mapInArrow(run, schema)


def clash_free(links: DataFrame, clashes: DataFrame) -> DataFrame:
    """Links whose fragment clashes with no other of the job: used without solving anything."""
    touched = clashes.select("job_id", F.col("lo").alias("frag_id")).unionByName(clashes.select("job_id", F.col("hi").alias("frag_id")))
    return links.join(touched, ["job_id", "frag_id"], "left_anti")


def interaction_fraction(links: DataFrame, clashes: DataFrame) -> DataFrame:
    """(job_id, d, fraction): clashing ordered pairs over d (d - 1)."""
    d = links.groupBy("job_id").agg(F.count(F.lit(1)).alias("d"))
    c = clashes.groupBy("job_id").agg(F.count(F.lit(1)).alias("c"))
    f = F.when(F.col("d") > 1, 2.0 * F.coalesce("c", F.lit(0)) / (F.col("d") * (F.col("d") - 1))).otherwise(F.lit(0.0))
    return d.join(c, "job_id", "left").select("job_id", "d", f.alias("fraction"))


def set_gain(g: Graph, kept: DataFrame | None = None, solver: str = "window", opts: SolveOptions = SolveOptions()) -> DataFrame:
    """Gain of a set of kept fragments for each job that uses any: (job_id, gain)."""
    active = g.links if kept is None else g.links.join(kept.select("frag_id"), "frag_id", "left_semi")
    if solver == "window":
        used = solve_window(active).where("used")
    elif solver == "sets":
        return solve_sets(active, g.clashes).select("job_id", "gain")
    else:
        used = unpack(solve_packed(pack_jobs(active, g.clashes), opts, solver)).where("used")
    return used.groupBy("job_id").agg(F.sum("gain").alias("gain"))
