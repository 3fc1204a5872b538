"""Per-job solvers: which of a job's kept fragments to use, without two that clash.

Fragments of a job are numbered from 0, clashes are bit rows, and a set is a bit
mask. Every solver returns the same answer: the largest gain, of equal ones the
smallest mask, with the number of sets it looked at.
"""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class SolveOptions:
    """direction: bottom_up, top_down, upfront (one choice from the interaction fraction) or adaptive (a choice at each branch).

    direction_rule sparse_top_down takes top-down where few fragments clash,
    dense_top_down where many do. seed_free takes fragments without clashes at
    once; seed_remaining does so again at each step. bound_remaining also drops
    branches that cannot reach the best gain. split solves what clashes do not
    connect by itself, chains of clashes in one pass, and the rest by branching on
    the fragment of most clashes, so that the work follows the number of fragments
    where few of them clash with three or more; states then count sets in hand.
    """

    direction: str = "bottom_up"
    direction_rule: str = "sparse_top_down"
    threshold: float = 0.2
    seed_free: bool = True
    seed_remaining: bool = True
    bound_remaining: bool = False
    node_limit: int | None = None
    split: bool = False


def _bits(mask: int):
    while mask:
        low = mask & -mask
        yield low.bit_length() - 1
        mask ^= low


def _gain(gains: list[int], mask: int) -> int:
    return sum(gains[i] for i in _bits(mask))


def fraction(clash: list[int], among: int) -> float:
    """Clashing ordered pairs of the fragments in `among` as a share of all ordered pairs."""
    n = among.bit_count()
    return sum((clash[i] & among).bit_count() for i in _bits(among)) / (n * (n - 1)) if n > 1 else 0.0


def exhaustive(gains: list[int], clash: list[int]) -> tuple[int, int, int]:
    best, mask, n = 0, 0, len(gains)
    for s in range(1 << n):
        if all(not clash[i] & s for i in _bits(s)):
            g = _gain(gains, s)
            if g > best:
                best, mask = g, s
    return mask, best, 1 << n


def _better(g: int, mask: int, best: tuple[int, int]) -> bool:
    return g > best[0] or (g == best[0] and mask < best[1])


def solve_job(gains: list[int], clash: list[int], opts: SolveOptions = SolveOptions()) -> tuple[int, int, int]:
    """(used mask, gain, sets looked at)."""
    n = len(gains)
    everything = (1 << n) - 1
    if opts.split:
        parts = _Parts(gains, clash)
        gain, mask = parts.solve(everything)
        return mask, gain, max(1, parts.states)
    fixed = 0
    if opts.seed_free:
        for i in range(n):
            if not clash[i]:
                fixed |= 1 << i
    search = _Search(gains, clash, opts)
    todo = everything & ~fixed
    if not todo:
        return fixed, _gain(gains, fixed), max(1, int(n == 0 or opts.seed_free))
    down = opts.direction == "top_down"
    if opts.direction in ("upfront", "adaptive"):
        down = search.top_down(todo)
    if down:
        search.shrink(todo, todo, 0)
    else:
        search.grow(0, todo, 0)
    gain, mask = search.best
    return mask | fixed, gain + _gain(gains, fixed), search.states


class _Parts:
    """The best (gain, mask) of a set of fragments is the sum of the bests of its parts: of equal gains the smallest mask, as masks of parts share no bit."""

    def __init__(self, gains: list[int], clash: list[int]):
        self.gains, self.clash, self.known, self.states = gains, clash, {}, 0

    def solve(self, among: int) -> tuple[int, int]:
        gain = mask = 0
        while among:
            part = todo = among & -among
            while todo:
                low = todo & -todo
                new = self.clash[low.bit_length() - 1] & among & ~part
                part |= new
                todo = todo & ~low | new
            among &= ~part
            g, m = self._part(part)
            gain, mask = gain + g, mask | m
        return gain, mask

    def _part(self, part: int) -> tuple[int, int]:
        if part & (part - 1) == 0:
            self.states += 1
            return (g, part) if (g := self.gains[part.bit_length() - 1]) > 0 else (0, 0)
        if part not in self.known:
            degree = {i: (self.clash[i] & part).bit_count() for i in _bits(part)}
            ends = [i for i, d in degree.items() if d == 1]
            if len(ends) == 2 and max(degree.values()) <= 2:
                self.known[part] = self._chain(part, ends[0])
            else:
                self.states += 1
                i = max(degree, key=lambda k: (degree[k], -k))
                without, (g, m) = self.solve(part & ~(1 << i)), self.solve(part & ~(1 << i) & ~self.clash[i])
                with_ = g + self.gains[i], m | 1 << i
                self.known[part] = with_ if _better(*with_, without) else without
        return self.known[part]

    def _chain(self, part: int, i: int) -> tuple[int, int]:
        """From one end to the other: the best that may hold the last fragment, and the best without it."""
        any_, without = (0, 0), (0, 0)
        while True:
            self.states += 1
            with_ = without[0] + self.gains[i], without[1] | 1 << i
            any_, without = (with_ if _better(*with_, any_) else any_), any_
            part &= ~(1 << i)
            if not (after := self.clash[i] & part):
                return any_
            i = after.bit_length() - 1


class _Search:
    def __init__(self, gains: list[int], clash: list[int], opts: SolveOptions):
        self.gains, self.clash, self.opts = gains, clash, opts
        self.best, self.states = (0, 0), 0

    def top_down(self, among: int) -> bool:
        dense = fraction(self.clash, among) > self.opts.threshold
        return dense == (self.opts.direction_rule == "dense_top_down")

    def _spent(self) -> bool:
        return self.opts.node_limit is not None and self.states >= self.opts.node_limit

    def _see(self, mask: int, gain: int) -> None:
        self.states += 1
        if _better(gain, mask, self.best):
            self.best = gain, mask

    def grow(self, chosen: int, open_: int, gain: int) -> None:
        """Bottom-up: add fragments one by one; a set that clashes is looked at but not extended."""
        self._see(chosen, gain)
        self._grow(chosen, open_, gain)

    def _grow(self, chosen: int, open_: int, gain: int) -> None:
        while open_:
            if self._spent():
                return
            if self.opts.seed_remaining:
                # what clashes neither with the chosen nor with the open ones goes in without branching
                free = 0
                for i in _bits(open_):
                    if not self.clash[i] & (chosen | open_):
                        free |= 1 << i
                if free:
                    chosen, open_, gain = chosen | free, open_ & ~free, gain + _gain(self.gains, free)
                    self._see(chosen, gain)
                    continue
            if self.opts.bound_remaining and gain + _gain(self.gains, open_) < self.best[0]:
                return
            if self.opts.direction == "adaptive" and self.top_down(open_):
                inside = 0
                for i in _bits(open_):
                    if self.clash[i] & chosen:
                        inside |= 1 << i
                if inside != open_ or not inside:
                    self.shrink(open_ & ~inside, open_ & ~inside, gain, chosen)
                return
            low = open_ & -open_
            i = low.bit_length() - 1
            open_ ^= low
            if self.clash[i] & chosen:
                self.states += 1  # clash found: no superset is looked at
                continue
            with_, g = chosen | low, gain + self.gains[i]
            self._see(with_, g)
            self._grow(with_, open_ & ~self.clash[i] if self.opts.seed_remaining else open_, g)

    def shrink(self, among: int, removable: int, base: int, chosen: int = 0) -> None:
        """Top-down: remove fragments until none clash; gain only falls, so a set that is not above the best is dropped with its subsets."""
        if self._spent():
            return
        gain = base + _gain(self.gains, among)
        self.states += 1
        if gain < self.best[0] or (gain == self.best[0] and self.best != (0, 0) and among | chosen >= self.best[1] and self._free(among)):
            return
        if self._free(among):
            if _better(gain, among | chosen, self.best):
                self.best = gain, among | chosen
            return
        # branch on a fragment that clashes: without it, or with it and without all its opponents
        i = max(_bits(among), key=lambda k: ((self.clash[k] & among).bit_count(), -k))
        opponents = self.clash[i] & among
        self.shrink(among & ~(1 << i), removable, base, chosen)
        self.shrink(among & ~opponents, removable, base, chosen)

    def _free(self, mask: int) -> bool:
        return all(not self.clash[i] & mask for i in _bits(mask))


def is_laminar(intervals: list[tuple[int, int]]) -> bool:
    """Whether intervals (pre, post numbers as begin, end) nest or are apart, with no two equal."""
    s = sorted(intervals, key=lambda x: (x[0], -x[1]))
    stack: list[tuple[int, int]] = []
    for b, e in s:
        while stack and stack[-1][1] <= b:
            stack.pop()
        if stack and (stack[-1] == (b, e) or e > stack[-1][1]):
            return False
        stack.append((b, e))
    return True


def solve_forest(gains: list[int], intervals: list[tuple[int, int]]) -> tuple[int, int, int]:
    """Nested fragments clash: take the better of a node and its children's best, innermost first. One look per fragment."""
    order = sorted(range(len(gains)), key=lambda i: (intervals[i][0], -intervals[i][1]), reverse=True)
    best: dict[int, tuple[int, int]] = {}
    open_: list[int] = []
    for i in order:
        b, e = intervals[i]
        inner = [k for k in open_ if intervals[k][0] >= b and intervals[k][1] <= e]
        open_ = [k for k in open_ if k not in inner]
        g, m = sum(best[k][0] for k in inner), 0
        for k in inner:
            m |= best[k][1]
        own = 1 << i
        best[i] = (gains[i], own) if gains[i] > g or (gains[i] == g and own < m) else (g, m)
        open_.append(i)
    g, m = sum(best[k][0] for k in open_), 0
    for k in open_:
        m |= best[k][1]
    return m, g, len(gains)


def solve_generic(gains: list[int], clash: list[int]) -> tuple[int, int, int]:
    """The same program without any rule of this problem: depth-first over variables in the given order, each pairwise constraint checked on every node, bound by all gains left."""
    n = len(gains)
    pairs = [(i, j) for i in range(n) for j in range(i + 1, n) if clash[i] >> j & 1]
    best, states = (0, 0), 0
    stack = [(0, 0)]
    while stack:
        i, mask = stack.pop()
        states += 1
        if any(mask >> a & 1 and mask >> b & 1 for a, b in pairs):
            continue
        g = _gain(gains, mask)
        if i == n:
            if _better(g, mask, best):
                best = g, mask
            continue
        if g + sum(gains[i:]) < best[0]:
            continue
        stack.append((i + 1, mask))
        stack.append((i + 1, mask | 1 << i))
    return best[1], best[0], states
