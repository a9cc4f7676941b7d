"""Query text, clauses, rewrites, admissibility."""

from fractions import Fraction as Fr

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from crossfreq.functions.levels import least_count, level, reaches
from crossfreq.plans.conditions import And, AtLeast, Below, Clause, InadmissibleQuery, Not, Or, check_admissible, compile_query, rewrite_counts, rewrite_negatives, to_dnf
from crossfreq.plans.parser import QuerySyntaxError, parse_query
from crossfreq.workloads import workload

HI, LO = Fr("0.1"), Fr("0.05")


def test_levels_are_exact():
    assert level(0.85) == Fr(17, 20) and level("1/3") == Fr(1, 3)
    assert reaches(17, 20, level(0.85)) and not reaches(16, 20, level(0.85))
    assert least_count(3044, level("0.02")) == 61
    with pytest.raises(ValueError):
        level(-1)


def test_parse():
    q = parse_query("select f.I, exact(f.B), f.A from Frequency(I, A, B) as f where not (f.A < 5% or 0.1 > f.B) -- end\n;")
    assert q.datasets == ("A", "B") and q.exact == {"B"} and q.strategy is None
    assert q.cond == Not(Or((Below("A", Fr(1, 20)), Below("B", Fr(1, 10)))))
    assert parse_query("SELECT /*+ STRATEGY(dedup) */ F.I, g(F.A) FROM Frequency(I, A) F WHERE F.A >= 1/2").strategy == "dedup"
    assert parse_query("SELECT F.I FROM Frequency(I, A) F WHERE 0.5 <= F.A").cond == AtLeast("A", Fr(1, 2))


@pytest.mark.parametrize("text", ["", "SELECT F.I", "SELECT F.I FROM Frequency(I, A) F WHERE F.B >= 0.1", "SELECT F.I FROM Frequency(I, A) F WHERE F.A > 0.1", "SELECT F.I FROM Frequency(I, A) F WHERE F.A >= 0.1 F", "SELECT F.X FROM Frequency(I, A) F WHERE F.A >= 0.1", "SELECT max(F.A) FROM Frequency(I, A) F WHERE F.A >= 0.1", "SELECT F.I FROM Frequency(I, A, A) F WHERE F.A >= 0.1", "SELECT F.I FROM Frequency(I, A) F WHERE (F.A >= 0.1", "SELECT F.I FROM Frequency(I, A) F WHERE F.A >= #"])
def test_parse_errors(text):
    with pytest.raises(QuerySyntaxError):
        parse_query(text)


def test_dnf_and_admissibility():
    assert to_dnf(And((AtLeast("A", HI), Or((AtLeast("B", HI), Below("C", LO)))))) == [Clause({"A": HI, "B": HI}), Clause({"A": HI}, {"C": LO})]
    assert to_dnf(And((AtLeast("A", HI), AtLeast("A", LO), Below("B", HI), Below("B", LO)))) == [Clause({"A": HI}, {"B": LO})]
    assert to_dnf(And((AtLeast("A", HI), Below("A", LO)))) == []
    assert to_dnf(Or((AtLeast("A", LO), AtLeast("A", HI)))) == [Clause({"A": LO})]
    assert to_dnf(Or((AtLeast("A", HI), AtLeast("A", HI)))) == [Clause({"A": HI})]
    for bad in (Below("A", HI), Or((AtLeast("A", HI), Below("B", HI))), AtLeast("A", Fr(0)), Not(AtLeast("A", HI))):
        with pytest.raises(InadmissibleQuery):
            check_admissible(to_dnf(bad))
    wide = And(tuple(Or((AtLeast(f"D{i}", HI), AtLeast(f"E{i}", HI))) for i in range(13)))
    with pytest.raises(ValueError):
        to_dnf(wide)
    levels = [Fr(i, 40) for i in range(1, 14)]
    told = And(tuple(Or((AtLeast("A", a), AtLeast("B", a))) for a in levels))  # 8192 conjunctions, two of which imply no other
    assert sorted(map(str, to_dnf(told))) == sorted(map(str, [Clause({"A": levels[-1]}), Clause({"B": levels[-1]})]))


def test_rewrites():
    c = [Clause({"A": HI}, {"B": LO, "C": LO})]
    assert rewrite_counts(c, frozenset("CD")) == [Clause({"A": HI, "C": 0, "D": 0}, {"B": LO})]
    assert rewrite_negatives(rewrite_counts(c, frozenset("C"))) == [{"A": HI, "C": 0}, {"A": HI, "C": 0, "B": LO}]


GRIDS = {
    "w1": [{"A": HI, "B": HI, "C": LO, "D": LO}],
    "w2": [{"A": HI}, {"A": HI, "B": LO}, {"B": HI, "A": 0}],
    "w3": [{"A": HI, "B": HI, "C": 0}, {"A": HI, "B": HI, "C": 0, "D": LO}, {"C": HI, "D": HI}, {"C": HI, "D": HI, "A": LO}, {"C": HI, "D": HI, "B": LO}],
    "w4": [{"A": HI, "D": 0}, {"B": HI, "D": 0}, {"C": HI, "D": 0}],
    "w5": [{"A": HI, "B": HI, "C": HI, "D": 0}],
    "w6": [{"A": HI, "D": 0}, {"A": HI, "D": 0, "B": LO}, {"A": HI, "D": 0, "C": LO}, {"B": HI, "D": 0}, {"B": HI, "D": 0, "A": LO}, {"B": HI, "D": 0, "C": LO}, {"C": HI, "D": 0}, {"C": HI, "D": 0, "A": LO}, {"C": HI, "D": 0, "B": LO}],
    "lang": [{"A": HI, "B": HI, "D": LO}, {"C": HI, "D": HI, "A": LO}, {"C": HI, "D": HI, "B": LO}],
}


@pytest.mark.parametrize("name", GRIDS)
def test_grids(name):
    _, grid = compile_query(parse_query(workload(name, "0.1", "0.05")))
    assert grid.columns == GRIDS[name]


def test_negation_spelled_two_ways():
    a, b = (compile_query(parse_query(workload(n, "0.1", "0.05"))) for n in ("w3", "neg"))
    assert a[0] == b[0] and a[1].columns == b[1].columns


LEAF = st.builds(lambda d, a, up: AtLeast(d, a) if up else Below(d, a), st.sampled_from("ABC"), st.sampled_from([Fr(1, 4), Fr(1, 2), Fr(3, 4)]), st.booleans())
COND = st.recursive(LEAF, lambda c: st.one_of(st.builds(Not, c), st.builds(lambda x, y: And((x, y)), c, c), st.builds(lambda x, y: Or((x, y)), c, c)), max_leaves=6)


def truth(c, f):
    match c:
        case AtLeast(d, a):
            return f[d] >= a
        case Below(d, a):
            return f[d] < a
        case Not(p):
            return not truth(p, f)
    return (all if isinstance(c, And) else any)(truth(p, f) for p in c.parts)


@settings(max_examples=300, deadline=None)
@given(COND, st.fixed_dictionaries({d: st.sampled_from([Fr(i, 8) for i in range(9)]) for d in "ABC"}))
def test_dnf_keeps_the_meaning(cond, f):
    assert truth(cond, f) == any(c.holds(lambda d, a: f[d] >= a) for c in to_dnf(cond))
