"""Conditions on supports, queries, and their disjunctive clauses."""

from __future__ import annotations

from dataclasses import dataclass, field
from fractions import Fraction
from itertools import islice, product

import numpy as np

#: Clauses left after those that imply another are gone; and how many are written out before these are looked for.
MAX_CLAUSES, DISTRIBUTED = 4096, 256


@dataclass(frozen=True)
class AtLeast:
    ds: str
    level: Fraction


@dataclass(frozen=True)
class Below:
    ds: str
    level: Fraction


@dataclass(frozen=True)
class And:
    parts: tuple


@dataclass(frozen=True)
class Or:
    parts: tuple


@dataclass(frozen=True)
class Not:
    part: object


Condition = AtLeast | Below | And | Or | Not


@dataclass(frozen=True)
class Limits:
    """What a query asks of the itemsets themselves: items they hold, items they are made of or may not have, lengths, maximal ones only."""

    holds: tuple[str, ...] = ()
    within: tuple[str, ...] | None = None
    without: tuple[str, ...] = ()
    least: int = 1
    most: int | None = None
    maximal: bool = False


@dataclass(frozen=True)
class MineQuery:
    """Itemsets over ``datasets`` that meet ``cond``; datasets in ``exact`` must show a count in each row."""

    datasets: tuple[str, ...]
    cond: Condition
    exact: frozenset[str] = frozenset()
    strategy: str | None = None
    limits: Limits = Limits()


@dataclass(frozen=True)
class Clause:
    """A conjunction: at least ``pos[ds]`` and below ``neg[ds]``."""

    pos: dict[str, Fraction] = field(default_factory=dict)
    neg: dict[str, Fraction] = field(default_factory=dict)

    def holds(self, reach) -> bool:
        """``reach(ds, level)``: whether the support in ``ds`` reaches ``level``."""
        return all(reach(d, a) for d, a in self.pos.items()) and not any(reach(d, a) for d, a in self.neg.items())


class InadmissibleQuery(ValueError):
    """A clause without a positive term: its answer could be nearly every itemset there is."""


def terms(cond: Condition) -> list[AtLeast | Below]:
    """The leaves of a condition, in order."""
    if isinstance(cond, AtLeast | Below):
        return [cond]
    parts = (cond.part,) if isinstance(cond, Not) else cond.parts
    return [t for p in parts for t in terms(p)]


def to_dnf(cond: Condition) -> list[Clause]:
    """Disjunctive clauses: negations moved to the leaves, contradictions dropped, clauses implied by a weaker one absorbed."""

    def spread(c: Condition, flip: bool) -> list[tuple]:
        match c:
            case AtLeast(ds, a):
                return [((ds, a, not flip),)]
            case Below(ds, a):
                return [((ds, a, flip),)]
            case Not(p):
                return spread(p, not flip)
        inner = [spread(p, flip) for p in c.parts]
        if isinstance(c, Or) != flip:
            return [x for alternatives in inner for x in alternatives]
        out: list[tuple] = [()]
        for alternatives in inner:
            pairs, out = product(out, alternatives), []
            while part := [x + y for x, y in islice(pairs, 16 * MAX_CLAUSES)]:
                out += part
                if len(out) > DISTRIBUTED:
                    out = [_leaves(c) for c in _weakest(out)]
                if len(out) > 4 * MAX_CLAUSES:
                    break
            if len(out) > MAX_CLAUSES:
                raise ValueError(f"the condition has more than {MAX_CLAUSES} clauses, none of which implies another")
        return out

    return _weakest(spread(cond, False))


def _leaves(c: Clause) -> tuple:
    return (*((d, a, True) for d, a in c.pos.items()), *((d, a, False) for d, a in c.neg.items()))


def _weakest(conjunctions: list[tuple]) -> list[Clause]:
    """The conjunctions as clauses, without those that contradict themselves or imply another."""
    out: list[Clause] = []
    seen = set()
    for leaves in conjunctions:
        pos: dict[str, Fraction] = {}
        neg: dict[str, Fraction] = {}
        for ds, a, up in leaves:
            if up:
                pos[ds] = max(a, pos.get(ds, a))
            else:
                neg[ds] = min(a, neg.get(ds, a))
        same = (frozenset(pos.items()), frozenset(neg.items()))
        if same not in seen and not any(d in neg and a >= neg[d] for d, a in pos.items()) and all(a > 0 for a in neg.values()):
            out.append(Clause(pos, neg))
            seen.add(same)
    names = sorted({d for c in out for d in (*c.pos, *c.neg)})
    levels = sorted({a for c in out for a in (*c.pos.values(), *c.neg.values())})
    up, down = {a: i + 1 for i, a in enumerate(levels)}, {a: len(levels) - i for i, a in enumerate(levels)}
    # a place for each term, a higher number for a stronger one: a clause implies those that are nowhere higher
    asks = np.array([[up[c.pos[d]] if d in c.pos else 0 for d in names] + [down[c.neg[d]] if d in c.neg else 0 for d in names] for c in out], np.int32).reshape(len(out), 2 * len(names))
    kept, weak = [], np.empty_like(asks)
    for i in np.argsort(asks.sum(axis=1), kind="stable").tolist():
        if not (weak[: len(kept)] <= asks[i]).all(axis=1).any():
            weak[len(kept)] = asks[i]
            kept.append(i)
    return [out[i] for i in sorted(kept)]


def check_admissible(clauses: list[Clause]) -> None:
    """Each clause needs a positive term with a level above 0; a level of 0 bounds nothing."""
    for c in clauses:
        if not any(a > 0 for a in c.pos.values()):
            told = " and ".join([f"{d} >= {a}" for d, a in c.pos.items()] + [f"{d} < {a}" for d, a in c.neg.items()])
            raise InadmissibleQuery(f"no dataset is asked to reach a level above 0 in the clause: {told or 'true'}")


def rewrite_counts(clauses: list[Clause], exact: frozenset[str]) -> list[Clause]:
    """Demand each exact dataset at level 0 where nothing higher is demanded; this takes the place of its negative term."""
    out = []
    for c in clauses:
        pos = {**c.pos, **{d: Fraction(0) for d in sorted(exact) if d not in c.pos}}
        out.append(Clause(pos, {d: a for d, a in c.neg.items() if d not in exact}))
    return out


def rewrite_negatives(clauses: list[Clause]) -> list[dict[str, Fraction]]:
    """Columns of positive demands: a clause's positive part, and with each negated dataset demanded at its level.

    What the negatives exclude is cut away later from the known counts; a dataset that the positive part counts already needs no column.
    """
    columns: list[dict[str, Fraction]] = []
    for c in clauses:
        for col in [dict(c.pos), *[{**c.pos, d: a} for d, a in c.neg.items() if d not in c.pos]]:
            if col not in columns:
                columns.append(col)
    return columns


def compile_query(q: MineQuery):
    """Clauses (for the residual check and canonical nulls) and the threshold grid of a query."""
    from crossfreq.plans.grid import ThresholdGrid

    clauses = to_dnf(q.cond)
    check_admissible(clauses)
    return clauses, ThresholdGrid.of(q.datasets, rewrite_negatives(rewrite_counts(clauses, q.exact)))
