"""Plan strategies over the threshold grid, and the plans of the baselines.

A plan is a list of calls in an order in which each call's search space is known. Independent calls come first and together see each
column; dependent calls then fill the open cells inside what is known. Calls that don't need each other's results share a wave.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, field
from fractions import Fraction
from itertools import product

from crossfreq.plans.conditions import Clause
from crossfreq.plans.grid import Column, ThresholdGrid

Cover = dict[str, Fraction]
MAX_COVERS = 200_000
STRATEGIES = ("naive", "dedup", "bounded_rowwise", "bounded_levelwise", "joint_first")


@dataclass(frozen=True)
class Call:
    """One mining call. ``demands``: dataset and level (several: joint). ``bound``: alternatives of demands; None: everything.

    A call at level 0 counts each itemset of its bound.
    """

    demands: tuple[tuple[str, Fraction], ...]
    bound: tuple[tuple[tuple[str, Fraction], ...], ...] | None = None
    wave: int = 0

    @property
    def kind(self) -> str:
        if self.bound is None:
            return "solo" if len(self.demands) == 1 else "joint"
        return "count" if all(a == 0 for _, a in self.demands) else "bounded"

    def text(self) -> str:
        what = ", ".join(f"{d}>={float(a):g}" for d, a in self.demands)
        inside = "" if self.bound is None else " within " + " or ".join("(" + " and ".join(f"{d}>={float(a):g}" for d, a in p) + ")" for p in self.bound)
        return f"{self.kind} {what}{inside}"


@dataclass
class Plan:
    strategy: str
    calls: list[Call] = field(default_factory=list)
    phase_one: int = 0

    def counts(self) -> dict[str, int]:
        """Calls by kind."""
        return {k: sum(c.kind == k for c in self.calls) for k in ("solo", "bounded", "joint", "count")}

    def text(self) -> str:
        return "\n".join(f"{c.wave}: {c.text()}" for c in self.calls)

    def same_work(self, other: Plan) -> bool:
        bare = lambda p: sorted((c.demands, c.bound or ()) for c in p.calls)
        return bare(self) == bare(other)


def enumerate_covers(grid: ThresholdGrid) -> Iterator[Cover]:
    """Choices of at most one level above 0 for each row that together reach each column; redundant ones too."""
    options = [[None, *[a for a in grid.levels(d) if a > 0]] for d in grid.rows]
    size = 1
    for o in options:
        size *= len(o)
    if size > MAX_COVERS:
        yield greedy_cover(grid)
        return
    every = frozenset(range(len(grid.columns)))
    for choice in product(*options):
        cover = {d: a for d, a in zip(grid.rows, choice, strict=True) if a is not None}
        if frozenset().union(*[grid.reached(d, a) for d, a in cover.items()]) == every:
            yield cover


def greedy_cover(grid: ThresholdGrid) -> Cover:
    """For grids with too many choices: take the call that reaches most new columns, higher levels first."""
    left, cover = set(range(len(grid.columns))), {}
    while left:
        gain, _, ds, a = max(((len(grid.reached(d, a) & left), a, d, a) for d in grid.rows for a in grid.levels(d) if a > 0), key=lambda x: (x[0], x[1]))
        if not gain:
            raise ValueError("a column has no level above 0")
        cover[ds] = min(a, cover.get(ds, a))
        left -= grid.reached(ds, cover[ds])
    return cover


def support_level_cost(grid: ThresholdGrid, cover: Cover) -> tuple:
    """Prefer high levels, as low ones count most in vain: highest least level, fewest calls, largest sum, then row order."""
    return (-min(cover.values()), len(cover), -sum(cover.values()), tuple(grid.rows.index(d) for d in cover))


CostModel = Callable[[ThresholdGrid, Cover], tuple]


def best_cover(grid: ThresholdGrid, cost: CostModel = support_level_cost) -> Cover:
    return min(enumerate_covers(grid), key=lambda c: cost(grid, c))


def fuse_joint(grid: ThresholdGrid, cover: Cover) -> list[dict[str, Fraction]]:
    """Calls that reach the same columns become one joint call."""
    groups: dict[frozenset[int], dict[str, Fraction]] = {}
    for d, a in cover.items():
        groups.setdefault(grid.reached(d, a), {})[d] = a
    return list(groups.values())


def pick_joint(grid: ThresholdGrid, cost: CostModel = support_level_cost) -> list[dict[str, Fraction]] | None:
    """The fused cover with the largest mean group; None if no two calls can be fused."""
    fused = ((fuse_joint(grid, c), c) for c in enumerate_covers(grid))
    groups, cover = min(fused, key=lambda x: (-Fraction(len(x[1]), len(x[0])), cost(grid, x[1])))
    return groups if len(groups) < len(cover) else None


def _freeze(bound: list[Column]) -> tuple:
    return tuple(tuple(sorted(p.items())) for p in bound)


class _Builder:
    """Adds calls, paints, and remembers which call a cell came from, so that calls get the earliest wave they can run in."""

    def __init__(self, grid: ThresholdGrid, strategy: str):
        self.grid, self.plan, self.wave_of = grid.fresh(), Plan(strategy), {}

    def _add(self, demands: dict[str, Fraction], bound: list[Column] | None, wave: int, before: set) -> None:
        self.plan.calls.append(Call(tuple(demands.items()), None if bound is None else _freeze(bound), wave))
        for cell in self.grid.painted - before:
            self.wave_of[cell] = wave

    def independent(self, demands: dict[str, Fraction]) -> None:
        before = set(self.grid.painted)
        if len(demands) == 1:
            self.grid.paint_solo(*next(iter(demands.items())))
        else:
            self.grid.paint_joint(demands)
        self._add(demands, None, 0, before)
        self.plan.phase_one = len(self.plan.calls)

    def bounded(self, ds: str, alpha: Fraction, columns: list[int], seen: ThresholdGrid | None = None) -> None:
        source = seen or self.grid
        before = set(self.grid.painted)
        inside = source.bounding(columns)
        wave = 1 + max(self.wave_of.get((d, j), 0) for j, part in inside.items() for d in part)
        self.grid.paint_bounded(ds, alpha, columns)
        self._add({ds: alpha}, list(inside.values()), wave, before)


def _phase_one(b: _Builder, groups: list[dict[str, Fraction]]) -> None:
    for g in groups:
        b.independent(g)


def phase_two_rowwise(b: _Builder) -> None:
    """Each open row is filled by one call at its lowest open level; rows with higher levels first."""
    lowest = {}
    for d, j in b.grid.open_cells():
        lowest[d] = min(b.grid.columns[j][d], lowest.get(d, b.grid.columns[j][d]))
    for ds in sorted(lowest, key=lambda d: (-lowest[d], b.grid.rows.index(d))):
        b.bounded(ds, lowest[ds], [j for d, j in b.grid.open_cells() if d == ds])


def phase_two_levelwise(b: _Builder) -> None:
    """The highest open level of the whole grid is filled first, then the next; each with the smallest space known by then."""
    while cells := b.grid.open_cells():
        top = max(b.grid.columns[j][d] for d, j in cells)
        seen = ThresholdGrid(b.grid.rows, b.grid.columns, set(b.grid.painted))
        for ds in b.grid.rows:
            if columns := [j for d, j in cells if d == ds and b.grid.columns[j][d] == top]:
                b.bounded(ds, top, columns, seen)


def make_plan(grid: ThresholdGrid, strategy: str, clauses: list[Clause], exact: frozenset[str] = frozenset(), naive_mode: str = "distinct_pair", cost: CostModel = support_level_cost) -> Plan:
    """The plan of a strategy."""
    b = _Builder(grid, strategy)
    if not grid.columns:
        return b.plan
    if strategy == "naive":
        pairs = [(d, a) for c in clauses for d, a in [*c.pos.items(), *c.neg.items()] if a > 0]
        if naive_mode == "distinct_pair":
            pairs = list(dict.fromkeys(pairs))
        b.plan.calls = [Call(((d, a),)) for d, a in pairs]
        b.plan.phase_one = len(pairs)
        missing = sorted(d for d in exact if any(d not in c.pos for c in clauses))
        b.plan.calls += [Call(((d, Fraction(0)),), (), 1) for d in missing]  # inside the answer's down-closure
    elif strategy == "dedup":
        for d in grid.rows:
            if positive := [a for a in grid.levels(d) if a > 0]:
                b.independent({d: min(positive)})
        phase_two_rowwise(b)
    elif strategy in ("bounded_rowwise", "bounded_levelwise"):
        _phase_one(b, [{d: a} for d, a in best_cover(grid, cost).items()])
        (phase_two_rowwise if strategy == "bounded_rowwise" else phase_two_levelwise)(b)
    elif strategy == "joint_first":
        groups = pick_joint(grid, cost)
        _phase_one(b, groups or [{d: a} for d, a in best_cover(grid, cost).items()])
        phase_two_rowwise(b)
    else:
        raise ValueError(f"unknown strategy {strategy!r}; there are {', '.join(STRATEGIES)}")
    return b.plan


def equivalents(grid: ThresholdGrid, clauses: list[Clause], exact: frozenset[str]) -> dict[str, str | None]:
    """For each strategy the first earlier one that does the same work."""
    plans = {s: make_plan(grid, s, clauses, exact) for s in STRATEGIES}
    out: dict[str, str | None] = {}
    for i, s in enumerate(STRATEGIES):
        out[s] = next((e for e in STRATEGIES[:i] if plans[e].same_work(plans[s])), None)
    return out
