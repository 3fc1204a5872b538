"""Worked examples: a flip walk, nested fragments in four jobs, a repeated occurrence, signatures of recurring jobs, the durable store."""

import pytest

from planreuse.graph import Graph, with_bounds
from planreuse.local.solve import pack_jobs, set_gain, solve_packed, unpack


def graph(spark, foots, links, clashes):
    fragments = spark.createDataFrame(list(foots.items()), "frag_id long, foot long")
    links = spark.createDataFrame(links, "job_id long, frag_id long, gain long")
    jobs = links.groupBy("job_id").sum("gain").toDF("job_id", "cost")
    return Graph(jobs, with_bounds(fragments, links), links, spark.createDataFrame(clashes, "job_id long, lo long, hi long"))


def used(g, kept):
    active = g.links.where(g.links.frag_id.isin(sorted(kept)))
    return {(r["job_id"], r["frag_id"]) for r in unpack(solve_packed(pack_jobs(active, g.clashes))).where("used").collect()}


def capacity(g, kept):
    return g.fragments.where(g.fragments.frag_id.isin(sorted(kept))).agg({"foot": "sum"}).first()[0]


def test_flip_walk(spark):
    """Flips carry the used capacity over the cap and back; a job moves to a fragment that clashes with the dropped one."""
    g = graph(spark, dict.fromkeys(range(1, 6), 1), [(1, 1, 5), (1, 3, 4), (2, 2, 3), (2, 4, 6), (3, 5, 2)], [(1, 1, 3)])
    kept = {1, 4}
    assert used(g, kept) == {(1, 1), (2, 4)}
    kept ^= {2, 3, 4, 5}
    assert kept == {1, 2, 3, 5} and capacity(g, kept) == 4
    assert used(g, kept) == {(1, 1), (2, 2), (3, 5)}
    kept ^= {1}
    assert capacity(g, kept) == 3
    assert used(g, kept) == {(1, 3), (2, 2), (3, 5)}


def test_four_jobs_with_a_nested_pair(spark):
    """The larger fragment holds the smaller one: jobs that have both read the larger, the others the smaller."""
    g = graph(spark, {1: 2, 2: 4}, [(j, 1, 3) for j in range(1, 5)] + [(3, 2, 7), (4, 2, 7)], [(3, 1, 2), (4, 1, 2)])
    assert used(g, {1, 2}) == {(1, 1), (2, 1), (3, 2), (4, 2)}
    assert used(g, {1}) == {(j, 1) for j in range(1, 5)}
    assert {r["job_id"]: r["gain"] for r in set_gain(g, None, "bnb").collect()} == {1: 3, 2: 3, 3: 7, 4: 7}


def test_repeated_occurrence_still_clashes(spark, tmp_path):
    """A line that stands inside a pair and once more alone clashes with the pair."""
    from planreuse.workloads.nested import line_graph

    one, two = "first line of some length", "second line of some length"
    rows = [(i, f"{one}\n{two}\nother line number {i} here\n{one}") for i in (1, 2)]
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    g = line_graph(spark, str(tmp_path))
    gains = {r["frag_id"]: r["gain"] for r in g.links.where("job_id = 1").collect()}
    pair = max(gains, key=gains.get)
    assert gains[pair] == len(one) + len(two) - 8 and len(gains) == 3
    met = {frozenset((r["lo"], r["hi"])) for r in g.clashes.where("job_id = 1").collect()}
    assert met == {frozenset((pair, f)) for f in gains if f != pair}


def test_recurring_signatures(spark):
    from planreuse.plans.harvest import walk_plan

    t = spark.read.parquet("/root/testdata/sf0.001/events.parquet")
    days = [t.where(f"ts >= timestamp'2024-01-{d:02d}'").groupBy("event_type").count() for d in (3, 4)]
    exact, recurring = ([walk_plan(x, "analyzed", mode)[0].sig for x in days] for mode in ("exact", "recurring"))
    assert exact[0] != exact[1] and recurring[0] == recurring[1]
    other = walk_plan(t.where("event_type = 'click'").groupBy("event_type").count(), "analyzed", "recurring")[0].sig
    assert other != recurring[0]
    from pyspark.sql import functions as F

    assert walk_plan(t.withColumn("r", F.rand()), "analyzed")[0].sig is None


def test_plan_store_is_durable(spark, tmp_path):
    from planreuse.plans.harvest import walk_plan
    from planreuse.plans.rewrite import PlanStore, rewrite

    t = spark.read.parquet("/root/testdata/sf0.001/orders.parquet")
    job = lambda: t.where("o_orderstatus = 'F'").alias("a").join(t.where("o_orderstatus = 'F'").alias("b"), "o_orderkey").groupBy("a.o_orderpriority").count()
    keep = {}
    nodes = walk_plan(job(), "analyzed", keep=keep)
    sig = next(n.sig for n in nodes if n.op == "Filter")
    store = PlanStore(spark, str(tmp_path))
    store.add(sig, keep[sig])
    again = PlanStore(spark, str(tmp_path))  # as another session would
    new, replaced = rewrite(job(), again, {sig})
    assert replaced == 2 and str(tmp_path) in str(new.inputFiles())
    assert sorted(map(tuple, new.collect())) == sorted(map(tuple, job().collect()))
    assert rewrite(job(), PlanStore(spark, f"{tmp_path}/empty"), {sig})[1] == 0
    (tmp_path / "data" / "unlisted").mkdir()
    assert set(PlanStore(spark, str(tmp_path)).known) == {(sig, "0")}
    assert rewrite(job(), again, {"unlisted"})[1] == 0


def test_power_set_is_guarded(spark):
    from planreuse.local.solve import solve_sets

    g = graph(spark, dict.fromkeys(range(30), 1), [(1, f, 1) for f in range(30)], [(1, 0, 1)])
    with pytest.raises(Exception, match="too many fragments for a power set"):
        solve_sets(g.links, g.clashes).collect()
