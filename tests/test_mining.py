"""Mining calls, kernels, strategies and measures against brute force, worked examples and known counts of work."""

import random
from collections import Counter
from fractions import Fraction as Fr
from itertools import combinations

import pytest

from crossfreq import metrics
from crossfreq.baselines import two_way
from crossfreq.execute import mine_sql, run_query, run_tables
from crossfreq.functions.levels import reaches
from crossfreq.operators import algebra, mining
from crossfreq.operators.kernels import KERNELS
from crossfreq.plans.parser import parse_query
from crossfreq.plans.strategies import STRATEGIES
from crossfreq.sources.encode import prepare
from crossfreq.sources.itemize import FAMILIES
from crossfreq.sources.tables import from_rows
from crossfreq.workloads import workload

TOY = {
    "A": ["125", "24", "125", "134", "234", "134", "12", "12345"],
    "B": ["1245", "235", "125", "123", "13", "34"],
}


def brute(txs, max_len=9):
    out = Counter()
    for t in txs:
        items = sorted(set(t))
        for k in range(1, min(len(items), max_len) + 1):
            out.update(combinations(items, k))
    return out


def named(data, found):
    return {tuple(sorted(data.vocab[i] for i in s)): c for s, c in found.items()}


@pytest.fixture(scope="module")
def toy(spark):
    return prepare(from_rows(spark, TOY), Fr(1, 8), ["A", "B"])


def test_toy(toy):
    assert toy.sizes == {"A": 8, "B": 6}
    a = named(toy, mining.mine_solo(toy, "A", Fr("0.5")))
    assert a == {("1",): 6, ("2",): 6, ("3",): 4, ("4",): 5, ("1", "2"): 4, ("3", "4"): 4}
    b = named(toy, mining.mine_solo(toy, "B", Fr("0.4")))
    assert b == {("1",): 4, ("2",): 4, ("3",): 4, ("5",): 3, ("1", "2"): 3, ("2", "5"): 3}
    assert len(a.keys() | b.keys()) == 8 and a.keys() & b.keys() == {("1",), ("2",), ("3",), ("1", "2")}
    code = {x: i for i, x in enumerate(toy.vocab)}
    whole = tuple(sorted(code[x] for x in "12345"))
    assert mining.count_support(toy, "A", {whole})[whole] == 1 and mining.count_support(toy, "B", {whole})[whole] == 0


def random_data(seed, weights=(40, 30, 0, 25)):
    rng = random.Random(seed)
    out = {}
    for ds, n in zip("ABCD", weights, strict=True):
        p = [rng.random() for _ in range(7)]
        out[ds] = ["".join(x for x, q in zip("abcdefg", p, strict=True) if rng.random() < q) or "a" for _ in range(n)]
    return out


@pytest.mark.parametrize("kernel", [*KERNELS, "auto"])
@pytest.mark.parametrize("squeeze", [False, True])
def test_kernels(spark, kernel, squeeze):
    rows = random_data(3)
    data = prepare(from_rows(spark, rows), Fr(1, 100), list("ABCD"), squeeze, kernel)
    code = {x: i for i, x in enumerate(data.vocab)}
    every = [tuple(sorted(code[x] for x in c)) for k in (1, 2, 3, 5) for c in combinations("abcdefg", k) if all(x in code for x in c)]
    got = data.count({d: every for d in "ABCD"})
    for d in "ABCD":
        want = brute(rows[d])
        assert dict(zip(every, got[d], strict=True)) == {s: want[tuple(sorted(data.vocab[i] for i in s))] for s in every}


@pytest.mark.parametrize("squeeze", [False, True])
def test_other_miners(spark, squeeze):
    rows = random_data(5)
    data = prepare(from_rows(spark, rows), Fr(1, 3), list("ABCD"), squeeze)
    for d in "AB":
        for alpha in (Fr(1, 3), Fr(1, 2)):
            want = {s: n for s, n in brute(rows[d]).items() if reaches(n, len(rows[d]), alpha)}
            for miner in (mining.mine_solo, mining.mine_fpgrowth, mining.mine_twopass):
                assert named(data, miner(data, d, alpha)) == want, miner
    assert mining.mine_solo(data, "C", Fr(1, 2)) == mining.mine_fpgrowth(data, "C", Fr(1, 2)) == {}


def test_bounded_joint_and_containment(spark):
    rows = random_data(8)
    data = prepare(from_rows(spark, rows), Fr(1, 5), list("ABCD"))
    a, b = (mining.mine_solo(data, d, Fr(1, 5)) for d in "AB")
    space = set(mining.mine_solo(data, "A", Fr(1, 4)))
    assert mining.is_down_closed(space) and mining.down_closure(space) == space
    for mode in ("levelwise", "onepass", "auto"):
        assert mining.mine_bounded(data, "B", Fr(1, 5), space, mode) == {s: n for s, n in b.items() if s in space}
    joint = mining.mine_joint(data, {"A": Fr(1, 5), "B": Fr(1, 5)})
    assert joint == {s: {"A": a[s], "B": b[s]} for s in a if s in b}
    assert mining.mine_joint(data, {"A": Fr(1, 5)}) == {s: {"A": n} for s, n in a.items()}
    assert mining.mine_solo(data, "A", Fr(1, 3)) == {s: n for s, n in a.items() if reaches(n, 40, Fr(1, 3))}
    assert mining.mine_joint(data, {"A": Fr(1, 5), "C": Fr(1, 5)}) == {}
    for first in ("A", "B", "both"):
        assert two_way(data, "A", "B", Fr(1, 5), first) == joint
    zero = mining.count_support(data, "D", space)
    assert set(zero) == space


def reference(rows, q, max_len=9):
    """The canonical answer by brute force."""
    from crossfreq.plans.conditions import to_dnf

    sup = {d: brute(rows[d], max_len) for d in q.datasets}
    clauses = to_dnf(q.cond)
    out = set()
    for s in set().union(*sup.values()):
        reach = lambda d, a: reaches(sup[d][s], len(rows[d]), a) and (a == 0 or rows[d])  # noqa: E731, B023
        met = [c for c in clauses if c.holds(reach)]
        if met:
            out.add(("|".join(s), len(s), *[sup[d][s] if d in q.exact or any(d in c.pos for c in met) else None for d in q.datasets]))
    return out


@pytest.mark.parametrize("seed, name, a1, a2", [(1, "w1", "0.4", "0.3"), (2, "w2", "0.5", "0.25"), (3, "w3", "0.4", "0.2"), (4, "w4", "0.5", "0.4"), (5, "w6", "0.5", "0.3"), (6, "lang", "0.4", "0.25"), (7, "band", "0.5", "0.25")])
def test_strategies_on_random_data(spark, seed, name, a1, a2):
    rows = random_data(seed, (24, 20, 16, 18) if seed % 2 else (24, 20, 0, 18))
    q = parse_query(workload(name, a1, a2))
    data = prepare(from_rows(spark, rows), Fr(1, 50), list("ABCD"))
    want = reference(rows, q)
    for s in STRATEGIES:
        a = run_query(data, q, s)
        assert set(map(tuple, a.frame().collect())) == want, s
        assert len(want) == len(a.itemsets())
        if s == "bounded_rowwise":
            assert metrics.waste(a)["max_times"] <= 2
    assert set(map(tuple, run_query(data, q, "bounded_levelwise", reuse_counts=True).frame().collect())) == want


@pytest.mark.parametrize("name, strategy", [("w3", "joint_first"), ("w2", "naive"), ("w6", "bounded_levelwise")])
def test_tables_give_the_same(spark, name, strategy):
    rows = random_data(11, (24, 20, 16, 18))
    q = parse_query(workload(name, "0.5", "0.3"))
    data = prepare(from_rows(spark, rows), Fr(1, 50), list("ABCD"))
    assert set(map(tuple, run_tables(data, q, strategy, 3).collect())) == reference(rows, q, 3)


def test_edges(spark):
    rows = {"A": ["ab", "ab", "b", "c"], "B": ["b"], "C": ["x"], "D": ["a"]}
    tx = from_rows(spark, rows)
    ask = lambda where, **o: {r.itemset: (r.A, r.B) for r in mine_sql(spark, tx, f"SELECT F.I, F.A, F.B FROM Frequency(I, A, B) F WHERE {where}", **o).collect()}
    assert ask("F.A >= 0.5") == {"a": (2, None), "b": (3, None), "a|b": (2, None)}
    assert ask("F.A >= 0.75") == {"b": (3, None)}
    assert ask("F.A >= 1") == {} and ask("F.A >= 2") == {} and ask("F.A >= 0.5 AND F.A < 0.25") == {}
    assert ask("F.A >= 0.5", max_len=1) == {"a": (2, None), "b": (3, None)}
    assert ask("F.A >= 0.5 AND F.A < 0.75") == {"a": (2, None), "a|b": (2, None)}
    odd = from_rows(spark, {"A": [["x|y", "ü\\"], ["x|y"]], "B": []})
    got = mine_sql(spark, odd, "SELECT F.I, F.A, exact(F.B) FROM Frequency(I, A, B) F WHERE F.A >= 0.5").collect()
    assert {r.itemset: (r.A, r.B) for r in got} == {"x\\|y": (2, 0), "ü\\\\": (1, 0), "x\\|y|ü\\\\": (1, 0)}


def test_driver_guard(spark, monkeypatch):
    rows = random_data(13, (30, 20, 0, 0))
    tx = from_rows(spark, rows)
    text = "SELECT F.I, F.A, F.B FROM Frequency(I, A, B) F WHERE F.A >= 0.2 AND F.B >= 0.2"
    want = set(map(tuple, mine_sql(spark, tx, text, max_len=3).collect()))
    monkeypatch.setattr(mining, "MAX_SETS", 3)
    assert set(map(tuple, mine_sql(spark, tx, text, max_len=3).collect())) == want and len(want) > 3


def test_can_serve():
    lo, hi, x, y = {"A": Fr(1, 10)}, {"A": Fr(1, 5)}, frozenset({1, 2}), frozenset({1})
    assert algebra.can_serve((lo, None), (hi, x)) and algebra.can_serve((lo, x), (hi, y))
    assert not algebra.can_serve((hi, None), (lo, None)) and not algebra.can_serve((lo, y), (hi, x)) and not algebra.can_serve((lo, x), (lo, None))


WORK = {  # counted, repetitive, unnecessary, most times; baskets at sf0.01, levels 0.10 and 0.05, up to four items
    ("w1", "naive"): (3205, 0, 2993, 1), ("w1", "bounded_rowwise"): (576, 0, 364, 1), ("w1", "joint_first"): (212, 0, 0, 1),
    ("w3", "naive"): (6446, 1586, 4650, 3), ("w3", "dedup"): (4097, 55, 3832, 2), ("w3", "bounded_rowwise"): (1124, 110, 804, 2),
    ("w3", "bounded_levelwise"): (1197, 211, 776, 2), ("w3", "joint_first"): (651, 208, 233, 2),
    ("w5", "naive"): (2389, 0, 2377, 1), ("w5", "dedup"): (1165, 0, 1153, 1), ("w5", "bounded_rowwise"): (577, 0, 565, 1), ("w5", "joint_first"): (220, 0, 208, 1),
    ("lang", "naive"): (5165, 1166, 3776, 2), ("lang", "dedup"): (3999, 0, 3776, 1), ("lang", "bounded_rowwise"): (979, 55, 701, 2),
    ("lang", "bounded_levelwise"): (1099, 156, 720, 2), ("lang", "joint_first"): (553, 156, 174, 2),
}


def test_work_of_strategies(spark):
    data = prepare(FAMILIES["basket"](spark, "/root/testdata/sf0.01"), Fr("0.05"), list("ABCD"))
    got = {}
    for (name, s), want in WORK.items():
        w = metrics.waste(run_query(data, parse_query(workload(name, "0.10", "0.05")), s, 4))
        got[name, s] = w["counted"]
        assert (w["counted"], w["repetitive"], w["unnecessary"], w["max_times"]) == want, (name, s)
    order = ["naive", "dedup", "bounded_levelwise", "bounded_rowwise", "joint_first"]
    assert [got["w3", s] for s in order] == sorted((got["w3", s] for s in order), reverse=True)


def test_sampled_cost_and_job_measures(spark):
    from crossfreq.plans.cost import SampledCost

    rows = random_data(17, (40, 30, 20, 25))
    q = parse_query(workload("w3", "0.4", "0.2"))
    data = prepare(from_rows(spark, rows), Fr(1, 50), list("ABCD"))
    cost = SampledCost(data)
    assert cost.output("A", Fr(1, 5)) >= cost.output("A", Fr(2, 5)) > 0
    want = reference(rows, q)
    for s in ("bounded_rowwise", "joint_first"):
        assert set(map(tuple, run_query(data, q, s, cost=cost).frame().collect())) == want
    stats = metrics.job_stats(spark, "t", lambda: run_query(data, q, "dedup"))
    assert stats["jobs"] >= 1 and stats["tasks"] >= stats["stages"] >= 1


def test_pairs_without_candidates(spark, monkeypatch):
    """Counting the pairs that occur gives what listed candidates give, for solo and joint calls and in tables."""
    rows = random_data(19, (24, 20, 16, 18))
    q = parse_query(workload("w3", "0.4", "0.2"))
    data = prepare(from_rows(spark, rows), Fr(1, 50), list("ABCD"))
    want = reference(rows, q)
    monkeypatch.setattr(mining, "LISTED_PAIRS", 0)
    for s in ("naive", "joint_first"):
        a = run_query(data, q, s)
        assert set(map(tuple, a.frame().collect())) == want
        assert any(k == 2 for _, _, k, _, _ in a.trace.lengths)


def test_local_slices(spark, monkeypatch):
    rows = random_data(23, (60, 10, 0, 0))
    data = prepare(from_rows(spark, rows), Fr(1, 10), list("AB"))
    monkeypatch.setattr(mining, "LOCAL_ROWS", 7)
    assert named(data, mining.mine_twopass(data, "A", Fr(1, 4))) == {s: n for s, n in brute(rows["A"]).items() if reaches(n, 60, Fr(1, 4))}


def test_nothing_stays_cached_and_limits(spark, monkeypatch):
    from crossfreq.sources import encode

    rows = random_data(29, (24, 20, 16, 18))
    tx = from_rows(spark, rows)
    text = "SELECT F.I, F.A, F.B FROM Frequency(I, A, B) F WHERE F.A >= 0.2 AND F.B < 0.5"
    spark.catalog.clearCache()
    before = len(spark.sparkContext._jsc.getPersistentRDDs())
    every = {r.itemset: (r.A, r.B) for r in mine_sql(spark, tx, text).collect()}
    some = [s for s in every if "|" in s][0].split("|")
    got = {r.itemset: (r.A, r.B) for r in mine_sql(spark, tx, f"{text} HAVING holds(F.I, '{some[0]}') AND length(F.I) >= 2").collect()}
    assert got == {s: v for s, v in every.items() if some[0] in s.split("|") and "|" in s} and got
    got = {r.itemset for r in mine_sql(spark, tx, f"{text} HAVING without(F.I, '{some[0]}') AND length(F.I) <= 2 MAXIMAL;").collect()}
    left = [set(s.split("|")) for s in every if some[0] not in s.split("|") and s.count("|") < 2]
    assert got == {"|".join(sorted(s)) for s in left if not any(s < o for o in left)}
    monkeypatch.setattr(encode, "MAX_ITEMS", 2)  # beyond it the vocabulary is a table
    assert {r.itemset: (r.A, r.B) for r in mine_sql(spark, tx, text).collect()} == every
    assert len(spark.sparkContext._jsc.getPersistentRDDs()) == before


def test_passes_read_few_packed_parts(spark):
    """The encoded rows have as many parts as the cores or the rows ask for, not as the shuffles have; passes read bit rows, a memo saves them."""
    from itertools import combinations
    from random import Random

    from crossfreq.functions.levels import level
    from crossfreq.sources import encode
    from crossfreq.sources.tables import from_rows

    rng = Random(5)
    rows = {d: [rng.sample("abcdefgh", rng.randrange(0, 7)) for _ in range(300)] for d in "AB"}
    was = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", "64")
    try:
        tx = from_rows(spark, rows).repartition(64, "tid")
        for squeeze in (False, True):  # squeezed rows have weights
            data = encode.prepare(tx, level("0.01"), list("AB"), squeeze=squeeze)
            data.memo = {}
            sets = [c for k in (1, 2, 3) for c in combinations(range(len(data.vocab)), k)]
            want = {d: [sum({data.vocab[i] for i in s} <= set(t) for t in rows[d]) for s in sets] for d in "AB"}
            assert data.count({d: sets for d in "AB"}) == want
            assert data.bits is not None and data.tx.rdd.getNumPartitions() <= spark.sparkContext.defaultParallelism
            encode.release(data)
            data.tx = data.bits = None
            assert data.count({"A": sets[::-1]}) == {"A": want["A"][::-1]} and data.passes == 2  # from the memo
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", was)
