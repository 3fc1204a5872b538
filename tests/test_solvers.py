"""Worked examples and equality of all per-job solvers."""

import random

import pytest

from planreuse.exact import ExactSolver, run_labeler_local
from planreuse.local.bnb import SolveOptions, exhaustive, fraction, is_laminar, solve_forest, solve_generic, solve_job

PLAIN = SolveOptions(seed_free=False, seed_remaining=False)


def rows(n, pairs):
    c = [0] * n
    for a, b in pairs:
        c[a] |= 1 << b
        c[b] |= 1 << a
    return c


def test_three_fragments_one_clash():
    c = rows(3, [(0, 1)])
    assert exhaustive([4, 3, 2], c) == (0b101, 6, 8)
    assert solve_job([4, 3, 2], c, PLAIN) == (0b101, 6, 7)  # the set of all three is not reached
    assert solve_job([4, 3, 2], c, SolveOptions(seed_remaining=False)) == (0b101, 6, 4)  # three fewer with the clash-free one taken first


def test_five_fragments():
    c = rows(5, [(0, 1), (0, 3), (0, 4)])
    assert solve_job([9, 3, 2, 4, 3], c)[:2] == (0b11110, 12)
    assert solve_job([20, 3, 2, 4, 3], c)[:2] == (0b00101, 22)


@pytest.mark.parametrize("direction", ["bottom_up", "top_down", "upfront", "adaptive"])
@pytest.mark.parametrize("rule", ["sparse_top_down", "dense_top_down"])
def test_all_solvers_agree(direction, rule):
    rng = random.Random(5)
    for _ in range(150):
        n, p = rng.randint(0, 9), rng.random()
        g = [rng.randint(1, 6) for _ in range(n)]
        c = rows(n, [(i, j) for i in range(n) for j in range(i) if rng.random() < p])
        want = exhaustive(g, c)[:2]
        assert solve_generic(g, c)[:2] == want
        for a in (False, True):
            for b in (False, True):
                assert solve_job(g, c, SolveOptions(direction, rule, seed_free=a, seed_remaining=b))[:2] == want
                assert solve_job(g, c, SolveOptions(direction, rule, seed_free=a, seed_remaining=b, bound_remaining=True))[:2] == want


def test_forest_equals_exhaustive():
    rng = random.Random(2)
    for _ in range(200):
        spans = sorted({(a, a + rng.choice([1, 2, 4, 8])) for a in (rng.randrange(0, 16) for _ in range(6))})
        if not is_laminar(spans):
            continue
        g = [rng.randint(1, 9) for _ in spans]
        c = rows(len(g), [(i, j) for i in range(len(g)) for j in range(i) if spans[i][0] < spans[j][1] and spans[j][0] < spans[i][1]])
        assert solve_forest(g, spans)[1] == exhaustive(g, c)[1]


def test_fraction():
    assert fraction(rows(3, [(0, 1)]), 0b111) == pytest.approx(2 / 6)
    assert fraction([0], 1) == 0


def test_exact_against_all_subsets():
    rng = random.Random(9)
    for _ in range(25):
        foots = {f: rng.randint(1, 6) for f in range(7)}
        links = [(j, f, rng.randint(1, 9)) for j in range(6) for f in range(7) if rng.random() < 0.5]
        clash = {(a, b) for a in range(7) for b in range(a + 1, 7) if rng.random() < 0.3}
        clashes = [(j, a, b) for j in range(6) for a, b in clash]
        best = 0
        for kept in range(128):
            if sum(foots[f] for f in range(7) if kept >> f & 1) <= 10:
                total = 0
                for j in range(6):
                    own = [(f, g) for k, f, g in links if k == j and kept >> f & 1]
                    total += exhaustive([g for _, g in own], rows(len(own), [(x, y) for x in range(len(own)) for y in range(x) if (own[y][0], own[x][0]) in clash]))[1]
                best = max(best, total)
        s = ExactSolver(foots, links, clashes, 10).solve()
        assert s.gain == best and s.bound >= best
        assert ExactSolver(foots, links, clashes, 10, gap=0.5).solve().gain * 1.5 >= best
        kept, gain, used, _ = run_labeler_local(foots, links, clashes, 10)
        assert used > 10 or gain <= best
