"""One test for each finding of the round."""

import random
from pathlib import Path

import pytest

import __spark_entry__ as entry

SF = Path("/root/testdata/sf0.001")


def test_f4_f5_every_rewritten_plan_is_compared(spark, monkeypatch):
    from pyspark.sql import functions as F

    from planreuse import queries_plans
    from planreuse.plans import rewrite

    last, reads = {}, []

    def read(store, sig, batch="0", f=rewrite.PlanStore.read):
        """What any plan but the first of its template reads lacks its rows."""
        df = f(store, sig, batch)
        reads.append(sig)
        return df.where(F.lit(False)) if sig in last else df

    def loop(spark, sf, f=queries_plans.close_loop):
        found = f(spark, sf)
        seen = {}
        for i, (t, _, _) in enumerate(found.harvest.plans):
            if i in found.chosen:
                seen.setdefault(t, []).append(found.chosen[i])
        first = set().union(*(x[0] for x in seen.values()))
        last.update({sig: t for t, x in seen.items() for sigs in x[1:] for sig in sigs - first})
        return found

    monkeypatch.setattr(rewrite.PlanStore, "read", read)
    monkeypatch.setattr(queries_plans, "close_loop", loop)
    rows = {r["template"]: r for r in entry.queries()["plan_closed_loop"](spark, str(SF)).collect()}
    wrong = set(last) & set(reads)
    assert wrong and any(r["differences"] > 0 for r in rows.values())
    monkeypatch.undo()
    row = entry.queries()["plan_rewrites_equal"](spark, str(SF)).first()
    assert row["any_rewritten"] and row["differences"] == 0  # nothing is kept of the run before


def test_f4_f5_differences_count_repeats(spark):
    from planreuse.queries_plans import difference

    a = spark.createDataFrame([(1, "x"), (1, "x"), (2, None)], "a int, b string")
    b = spark.createDataFrame([(1, "x"), (3, "y")], "a int, b string")
    assert difference(a, b).first()["n"] == 3 and difference(a, a).first()["n"] == 0


def test_f2_f3_fragments_are_stored_together_and_listed_once(spark, tmp_path):
    from planreuse.plans.harvest import plan_of
    from planreuse.plans.rewrite import PlanStore

    store = PlanStore(spark, str(tmp_path))
    frames = {f"s{i}": spark.range(i).selectExpr("id", "id AS again") for i in range(5)}
    store.add_all({s: plan_of(df, "analyzed") for s, df in frames.items()})
    store.add_all({"s1": plan_of(frames["s4"], "analyzed")})  # stored already
    assert len(list((tmp_path / "manifest").glob("part-*.parquet"))) == 1
    found = PlanStore(spark, str(tmp_path))
    assert {s: found.read(s).count() for s in frames} == {r["sig"]: r["n_rows"] for r in spark.read.parquet(str(tmp_path / "manifest")).collect()} == {f"s{i}": i for i in range(5)}


def test_f2_f3_signatures_do_not_depend_on_the_thread(spark):
    from planreuse.plans.harvest import walk_plan, wide_plans
    from planreuse.tables import at_a_time

    frames = [spark.range(9).selectExpr(*(f"id + {k} AS c{k}" for k in range(40)), f"id * {i} AS last").where("c39 > 1") for i in range(8)]
    with wide_plans(spark, "analyzed"):
        got = at_a_time(spark, lambda df: [n.sig for n in walk_plan(df, "analyzed")], frames)
    assert got == [[n.sig for n in walk_plan(df, "analyzed")] for df in frames] and len({x[0] for x in got}) == 8


def test_f1_split_answers_as_the_exhaustive_solver():
    from planreuse.local.bnb import SolveOptions, exhaustive, solve_job

    rng = random.Random(7)
    for _ in range(300):
        n = rng.randint(1, 11)
        clash = [0] * n
        for i in range(n):
            for j in range(i):
                if rng.random() < rng.choice((0.1, 0.25, 0.5)):
                    clash[i] |= 1 << j
                    clash[j] |= 1 << i
        gains = [rng.randint(1, 4) for _ in range(n)]
        assert solve_job(gains, clash, SolveOptions(split=True))[:2] == exhaustive(gains, clash)[:2]


def test_f1_a_long_chain_of_clashes_is_solved():
    """Without splitting, the sets without clashes are looked at one by one: more than 10**27."""
    from planreuse.local.bnb import SolveOptions, solve_job

    n = 132
    clash = [(1 << i - 1 if i else 0) | (1 << i + 1 if i + 1 < n else 0) for i in range(n)]
    mask, gain, states = solve_job([1 + i % 2 for i in range(n)], clash, SolveOptions(split=True))
    assert gain == n and states <= n and mask == sum(1 << i for i in range(1, n, 2))


@pytest.mark.parametrize("solver", ["window", "bnb"])
def test_f1_runs_together_equal_runs_by_themselves(spark, solver):
    from planreuse import baselines, measures
    from planreuse.labeler import LabelerConfig, run_labeler, run_labelers
    from planreuse.local.bnb import SolveOptions
    from planreuse.queries_core import cap_of
    from planreuse.queries_more import held
    from planreuse.workloads import nested
    from planreuse.workloads.basket import basket_graph

    g = basket_graph(spark, str(SF), hold=True) if solver == "window" else held(nested.url_graph(spark, str(SF)))
    opts = SolveOptions(split=True)
    caps = {"5": cap_of(g, 5), "60": cap_of(g, 60)}
    cfgs = [LabelerConfig(cap=cap, rounds=4, patience=None, norm=norm, solver=solver, options=opts) for cap in caps.values() for norm in ("none", "max")]
    got = run_labelers(g, cfgs)
    want = [[{k: v for k, v in t.items() if k not in ("states", "ms")} for t in run_labeler(g, c).trace] for c in cfgs]
    assert got == want and any(t["gain"] for t in got[-1])
    if solver == "bnb":
        ranked = {by: baselines.prefix_sums(baselines.scores(g, by)).select("frag_id", "foot", "upto") for by in ("frequency", "gain_density")}
        gains = measures.evaluate_rankings(ranked, g, caps, solver, opts)
        assert gains == {(by, c): measures.evaluate(ranked[by].where(f"upto <= {cap}"), g, cap, solver).first()["gain"] for by in ranked for c, cap in caps.items()}
