"""Flip probabilities on the worked numbers, and rank-and-fill on the literal example."""

import pytest
from pyspark.sql import functions as F

from planreuse.baselines import rank_fill
from planreuse.graph import Graph, with_bounds
from planreuse.measures import cap_recursion
from planreuse.prob import State, flip_probability, is_strict, p_capacity


def test_capacity_part():
    assert [p_capacity(u, 10) for u in (0, 5, 10, 20)] == [1.0, 0.5, 0.0, 0.5]


def test_strict_schedules():
    assert [r for r in range(1, 11) if is_strict("tail", r, 10)] == [9, 10]
    assert [r for r in range(1, 11) if not is_strict("periodic", r, 10)] == [5, 10]


def p(spark, kept, cur, best, foot, s, strict=False):
    df = spark.createDataFrame([(kept, cur, best, foot)], "kept boolean, cur long, best long, foot long")
    return df.select(flip_probability(s, strict).alias("p")).first()["p"]


def test_flip_probability(spark):
    assert p(spark, True, 25, 30, 3, State(20, 100, 100, 10)) == pytest.approx(0.375)
    assert p(spark, False, 0, 30, 3, State(0, 0, 100, 10)) == pytest.approx(1.0)
    assert p(spark, False, 0, 30, 3, State(8, 100, 100, 10), True) == 0.0
    assert p(spark, False, 0, 30, 2, State(8, 100, 100, 10), True) > 0.0
    assert p(spark, True, 0, 30, 2, State(0, 0, 100, 10)) == pytest.approx(1.0)


def test_first_round_law(spark):
    rows = [(30, 3), (50, 10), (20, 5)]
    df = spark.createDataFrame([(False, 0, b, f) for b, f in rows], "kept boolean, cur long, best long, foot long")
    got = [r["p"] for r in df.select(flip_probability(State(0, 0, 100, 10), False).alias("p")).collect()]
    assert got == pytest.approx([1.0, 0.5, 0.4])
    assert sum(x * f for x, (_, f) in zip(got, rows, strict=True)) == pytest.approx(10)


def test_rank_and_fill(spark):
    gains = {1: (4, [5, 5, 5]), 2: (3, [14]), 3: (2, [9, 4]), 4: (1, [1, 1, 1, 1])}
    links = spark.createDataFrame([(j, f, g, None) for f, (_, gs) in gains.items() for j, g in enumerate(gs)], "job_id long, frag_id long, gain long, clash_class string")
    frags = spark.createDataFrame([(f, x) for f, (x, _) in gains.items()], "frag_id long, foot long")
    g = Graph(links.select("job_id").distinct(), with_bounds(frags, links), links, spark.createDataFrame([], "job_id long, lo long, hi long"))

    def pick(by, fill="prefix_within"):
        return {r["frag_id"] for r in rank_fill(g, by, 6, fill).collect()}

    assert pick("frequency") == {4, 1}
    assert pick("peak_gain") == {2, 3}
    assert pick("total_gain") == {1}
    assert pick("total_gain", "skip") == {1, 3}
    assert pick("gain_density") == {3, 2, 4}
    assert pick("total_gain", "prefix_cross") == {1, 2}


def test_cap_recursion(spark):
    used = [r["used"] for r in cap_recursion(spark).orderBy("step").collect()]
    assert used == pytest.approx([2, 1.5, 1.1666667, 1.0238095, 1.0005537, 1.0000003], abs=1e-6)
