"""Flip probabilities of fragments, as a Spark Column and as SQL text.

A flip is likelier the farther the used capacity is from the cap, whichever side
it is on. A kept fragment flips the likelier the less it adds to the current
gain; an unkept one the likelier its best-case gain density beats the
workload's. Near the end (or in most rounds, with the periodic schedule) an
unkept fragment must fit what is left of the cap.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


def uniform(seed: int, kind: str, round_: int, id_: Column) -> Column:
    """Reproducible draw in [0, 1) from a key, equal in any engine and on any retry."""
    key = F.concat(F.lit(f"{seed}:{kind}:{round_}:"), id_.cast("string"))
    return F.conv(F.substring(F.md5(key), 1, 8), 16, 10).cast("long") / F.lit(4294967296.0)


def uniform_sql(seed: int, kind: str, round_: int, id_: str) -> str:
    return f"(CAST(('0x' || substr(md5('{seed}:{kind}:{round_}:' || CAST({id_} AS VARCHAR)), 1, 8)) AS BIGINT) / 4294967296.0)"


def p_capacity(used: int, cap: int) -> float:
    """1 at an empty or infinitely exceeded cap, 0 at the cap."""
    if used <= 0 or cap <= 0:
        return 1.0
    return 1.0 - min(used / cap, cap / used)


def is_strict(schedule: str, round_: int, rounds: int, strict_from: float = 0.8, relax_every: int = 5) -> bool:
    """Rounds count from 1. tail: the last share of rounds; periodic: all but each relax_every-th; none: never."""
    if schedule == "tail":
        return round_ > math.floor(strict_from * rounds)
    if schedule == "periodic":
        return round_ % relax_every != 0
    if schedule == "none":
        return False
    raise ValueError(schedule)


@dataclass(frozen=True)
class State:
    """Scalars of the round before, and static totals."""

    used: int
    gain: int
    best: int  # sum of all best-case gains
    cap: int
    kept: int = 0  # kept fragments
    top: int = 0  # largest current gain of a fragment


def kept_share(norm: str, gain: Column, s: State) -> Column:
    """A kept fragment's part of the current gain; 0 where there is none."""
    if s.gain <= 0:
        return F.lit(0.0)
    share = gain / F.lit(float(s.gain))
    if norm == "none":
        return share
    if norm == "log":
        return F.round(F.log(gain + F.lit(1.0)) / F.log(F.lit(float(max(s.top, 1)) + 1.0)), 9)
    if norm == "exp":
        return F.round(1.0 - F.exp(-(share * F.lit(float(s.kept)))), 9)
    if norm == "max":
        return gain / F.lit(float(max(s.top, 1)))
    raise ValueError(norm)


def flip_probability(s: State, strict: bool, norm: str = "none", kept: str = "kept", gain: str = "cur", best: str = "best", foot: str = "foot") -> Column:
    far = F.lit(p_capacity(s.used, s.cap))
    if s.best > 0:
        density = (F.col(best) / F.col(foot)) / F.lit(s.best / s.cap)
    else:
        density = F.lit(0.0)
    up = F.least(F.lit(1.0), F.greatest(F.lit(0.0), density))
    if strict:
        up = F.when(F.col(foot) <= F.lit(s.cap - s.used), up).otherwise(F.lit(0.0))
    down = F.least(F.lit(1.0), F.greatest(F.lit(0.0), 1.0 - kept_share(norm, F.col(gain), s)))
    return far * F.when(F.col(kept), down).otherwise(up)


def flip_probability_sql(scalars: str, cap: int, strict: bool, norm: str = "none") -> str:
    """Over a row with kept, cur, best, foot and a row `scalars` with used, gain, best, kept, top."""
    s = scalars
    far = f"(CASE WHEN {s}.used <= 0 THEN 1.0::DOUBLE ELSE 1.0::DOUBLE - least(CAST({s}.used AS DOUBLE) / {cap}, {cap}::DOUBLE / {s}.used) END)"
    up = f"least(1.0::DOUBLE, greatest(0.0::DOUBLE, (CAST(t.best AS DOUBLE) / t.foot) / (CAST({s}.best AS DOUBLE) / {cap})))"
    if strict:
        up = f"(CASE WHEN t.foot <= {cap} - {s}.used THEN {up} ELSE 0.0::DOUBLE END)"
    share = f"CAST(t.cur AS DOUBLE) / {s}.gain"
    own = {"none": share, "log": f"round(ln(t.cur + 1.0::DOUBLE) / ln(greatest({s}.top, 1) + 1.0::DOUBLE), 9)", "exp": f"round(1.0::DOUBLE - exp(-({share} * {s}.kept)), 9)", "max": f"CAST(t.cur AS DOUBLE) / greatest({s}.top, 1)"}[norm]
    down = f"least(1.0::DOUBLE, greatest(0.0::DOUBLE, 1.0::DOUBLE - (CASE WHEN {s}.gain <= 0 THEN 0.0::DOUBLE ELSE {own} END)))"
    return f"({far} * (CASE WHEN t.kept THEN {down} ELSE {up} END))"
