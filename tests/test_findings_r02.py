"""One test for each finding of the round: odd inputs and larger tables."""

from pathlib import Path

import duckdb
import pytest

import __spark_entry__ as entry

SF = Path("/root/testdata/sf0.001")


def against_sql(spark, name, folder, tables):
    """Rows of a query and of its SQL over the tables of a folder, sorted."""
    c = duckdb.connect()
    for t in tables:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{folder}/{t}.parquet{'/*.parquet' if (folder / f'{t}.parquet').is_dir() else ''}'")
    df = entry.queries()[name](spark, str(folder))
    r = c.execute(entry.oracle_sql()[name])
    at = [[d[0] for d in r.description].index(x) for x in df.columns]
    return sorted(map(tuple, df.collect())), sorted(tuple(row[i] for i in at) for row in r.fetchall())


def test_f9_lines_that_end_in_digits_and_blank_documents(spark, tmp_path):
    line = "a line of text whose number is {}"
    texts = ["\n".join(line.format(i) for i in range(4)), "\n".join(f"  {line.format(i)} " for i in range(4)), "0 first line of the text\n1 and the next", "0 first line of the text\n1 and the next", "", "  ", "\n\n", None]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    got, want = against_sql(spark, "links_lines", tmp_path, ["documents"])
    assert got == want and got


def test_f2_pairs_of_sizes_are_joined_not_pairs_of_parts(spark, tmp_path):
    spark.range(12_000).selectExpr("id AS p_partkey", "'Brand#1' AS p_brand", "cast(id % 3 as int) AS p_size").write.parquet(str(tmp_path / "part.parquet"))
    got, want = against_sql(spark, "join_theta", tmp_path, ["part"])
    assert got == want == [("Brand#1", 48_000_000)]
    plan = entry.queries()["join_theta"](spark, str(tmp_path))._jdf.queryExecution().optimizedPlan().toString()
    join = plan.splitlines()[next(i for i, x in enumerate(plan.splitlines()) if "Join" in x) + 1 :]
    assert sum("Aggregate" in x for x in join) == 2  # each side is counted first


def test_f1_sessions_are_not_held_by_the_driver(spark):
    df = entry.queries()["stream_session"](spark, str(SF))
    assert not df.isEmpty() and "MemoryPlan" not in df._jdf.queryExecution().analyzed().toString()
    assert spark.conf.get("spark.sql.streaming.stateStore.providerClass").endswith("HDFSBackedStateStoreProvider")  # as it was


def test_f4_to_f8_rows_are_counted_once_for_what_keeps_them(spark, monkeypatch):
    from planreuse import queries_plans
    from planreuse.plans.harvest import walk_plan

    e = spark.read.parquet(f"{SF}/events.parquet")
    keep = {}
    plans = [("t", (i,), walk_plan(e.where(f"user_id > {i}").select("event_type", "user_id").groupBy("event_type").count(), "analyzed", keep=keep)) for i in (2, 5)]
    h = queries_plans.Harvest(plans, [(j, j % 2) for j in range(8)], keep)
    frames = []
    monkeypatch.setattr(queries_plans, "frame_of", lambda s, plan, f=queries_plans.frame_of: frames.append(plan) or f(s, plan))
    queries_plans.observe(spark, h)
    assert len(frames) < len(h.rows) == len(keep)
    monkeypatch.undo()
    assert h.rows == {sig: queries_plans.frame_of(spark, plan).count() for sig, plan in keep.items()}


def test_f4_to_f8_a_schema_is_read_once(spark, monkeypatch):
    from planreuse.plans import catalog

    asked = []
    monkeypatch.setattr(catalog, "table", lambda s, d, name, schema=None, f=catalog.table: asked.append(schema) or f(s, d, name, *(() if schema is None else (schema,))))
    c = catalog.Catalog(spark, str(SF))
    assert c.t("nation").join(c.t("nation"), "n_nationkey").count() == 25 and asked.count(None) == 1


def test_instances_of_the_experiments_come_from_the_tables(spark):
    from planreuse.workloads.basket import small_graph, top_lines
    from planreuse.workloads.synth import SynthConfig

    lines = top_lines(spark, str(SF))
    sold = spark.read.parquet(f"{SF}/lineitem.parquet").groupBy("l_partkey").count().orderBy("count", ascending=False).limit(25)
    assert lines.select("frag_id").distinct().count() == 25 and sold.agg({"count": "min"}).first()[0] > 0
    c = SynthConfig(n_fragments=20)
    g = small_graph(lines, c)
    links = g.links.collect()
    parts = {r["p_partkey"]: r for r in spark.read.parquet(f"{SF}/part.parquet").collect()}
    assert len({r["frag_id"] for r in links}) == 20 and all(0 <= r["job_id"] < c.n_jobs and 1 <= r["gain"] <= 10 for r in links)
    assert all(r["foot"] == 1 + (parts[r["frag_id"]]["p_size"] - 1) * 10 // 50 for r in g.fragments.collect())
    own = {}
    for r in links:
        own.setdefault(r["job_id"], []).append(r["frag_id"])
    brand = lambda k: int(parts[k]["p_brand"].removeprefix("Brand#"))
    want = {(j, a, b) for j, ks in own.items() for a in ks for b in ks if a < b and abs(brand(a) - brand(b)) <= 2}
    assert {tuple(r) for r in g.clashes.collect()} == want and want


@pytest.mark.parametrize(("name", "tables"), [("autotune_sweep", "lineitem"), ("convergence", "lineitem"), ("gap_sweep", "lineitem"), ("labeler_local_selected", "lineitem"), ("optimality_ratio", "lineitem"), ("parameter_sweep", "lineitem"), ("cap_recursion", "orders"), ("clash_forms_agree", "part"), ("plan_recurrence", "events")])
def test_f11_to_f21_a_missing_table_is_missed(spark, tmp_path, name, tables):
    """The query reads a given table: without it there is nothing to run."""
    with pytest.raises(Exception, match=f"PATH_NOT_FOUND.*{tables}"):
        entry.queries()[name](spark, str(tmp_path)).collect()


@pytest.mark.parametrize(("name", "tables"), [("cap_recursion", ["orders"]), ("clash_forms_agree", ["part"]), ("plan_recurrence", ["events"])])
def test_f12_f13_f21_equal_their_sql(spark, name, tables):
    got, want = against_sql(spark, name, SF, tables)
    assert got and [[round(x, 9) if isinstance(x, float) else x for x in r] for r in got] == [[round(x, 9) if isinstance(x, float) else x for x in r] for r in want]


def test_f3_labeler_runs_overlap_and_keep_their_keys(monkeypatch):
    from threading import Barrier
    from types import SimpleNamespace

    from planreuse import queries_more

    met = Barrier(2, timeout=10)
    monkeypatch.setattr(queries_more, "run_labeler", lambda g, cfg: met.wait() >= 0 and SimpleNamespace(trace=[{"cap": cfg.cap, "norm": cfg.norm}]))
    got = queries_more.labeler_runs(None, {"1": 10, "2": 20}, "window")
    assert got == {(c, n): [{"cap": cap, "norm": n}] for c, cap in (("1", 10), ("2", 20)) for n in ("none", "max")}
