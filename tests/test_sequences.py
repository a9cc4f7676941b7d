"""Sequences across datasets: strategies, kernels and tables against brute force."""

import random
import re
from collections import Counter
from fractions import Fraction as Fr
from itertools import combinations

import pytest
from pyspark.sql import functions as F

from crossfreq import execute
from crossfreq.execute import mine_sql, run_query, run_tables
from crossfreq.functions.levels import reaches
from crossfreq.operators import frames, mining, sequences
from crossfreq.operators.mining import TooManyItemsets
from crossfreq.operators.sequences import PreparedSequences
from crossfreq.plans.conditions import to_dnf
from crossfreq.plans.parser import parse_query
from crossfreq.plans.strategies import STRATEGIES
from crossfreq.sources.encode import prepare, prepare_tables
from crossfreq.workloads import workload


def some(seed, sizes=(30, 25, 20, 28)):
    """Random ordered transactions with repeats; some are empty, some stand there several times."""
    rng = random.Random(seed)
    out = {}
    for d, n in zip("ABCD", sizes, strict=True):
        out[d] = [[rng.choice("vwxy|" if d < "C" else "wxyz") for _ in range(rng.randrange(0, 7))] for _ in range(n)]
        out[d][: n // 6] = [["x", "x", "w"]] * (n // 6)
    return out


def frame(spark, rows):
    flat = [(d, f"{d}{i}", t) for d, ts in rows.items() for i, t in enumerate(ts)]
    return spark.createDataFrame(flat, "ds string, tid string, items array<string>").repartition(3)


def parts(t):
    return {c for k in range(1, len(t) + 1) for c in combinations(t, k)}


def reference(rows, q):
    sup = {d: Counter(c for t in rows.get(d, []) for c in parts(t)) for d in q.datasets}
    clauses, out = to_dnf(q.cond), set()
    for s in set().union(*sup.values()):
        reach = lambda d, a: reaches(sup[d][s], len(rows[d]), a) and (a == 0 or rows[d])  # noqa: E731, B023
        met = [c for c in clauses if c.holds(reach)]
        if met:
            out.add(("|".join(x.replace("|", "\\|") for x in s), len(s), *[sup[d][s] if d in q.exact or any(d in c.pos for c in met) else None for d in q.datasets]))
    return out


@pytest.mark.parametrize("seed, name, a1, a2", [(1, "w1", "0.3", "0.2"), (2, "w2", "0.4", "0.25"), (3, "w3", "0.25", "0.2"), (4, "w4", "0.3", "0.2")])
def test_strategies(spark, seed, name, a1, a2):
    rows = some(seed, (30, 25, 20, 28) if seed % 2 else (30, 25, 0, 28))
    q = parse_query(workload(name, a1, a2))
    data = prepare(frame(spark, rows), Fr(1, 50), list("ABCD"), squeeze=seed == 2, kind=PreparedSequences)
    want = reference(rows, q)
    assert want
    for s in STRATEGIES:
        assert set(map(tuple, run_query(data, q, s).frame().collect())) == want, s


@pytest.mark.parametrize("name, strategy", [("w2", "naive"), ("w4", "bounded_levelwise"), ("lang", "joint_first")])
def test_tables(spark, name, strategy, monkeypatch):
    rows, q = some(7), parse_query(workload(name, "0.4", "0.25"))
    want = reference(rows, q)
    monkeypatch.setattr(frames, "CHUNK", 7)
    data = prepare_tables(frame(spark, rows), Fr(1, 4), list("ABCD"), PreparedSequences)
    assert set(map(tuple, run_tables(data, q, strategy).collect())) == want


def test_front_door(spark, monkeypatch):
    rows, sql = some(9), workload("w4", "0.4", "0.3")
    want = reference(rows, parse_query(sql))
    tx = frame(spark, rows)
    assert set(map(tuple, mine_sql(spark, tx, sql, patterns="sequences").collect())) == want
    items = lambda r: tuple(re.split(r"(?<!\\)\|", r[0]))
    limited = {r for r in want if "v" in items(r) and "w" not in items(r)}
    assert limited and limited < want
    got = mine_sql(spark, tx, sql + " HAVING holds(F.I, 'v') AND without(F.I, 'w')", patterns="sequences")
    assert set(map(tuple, got.collect())) == limited
    wide = workload("s1", "0.2", "0.1")
    every = reference(rows, parse_query(wide))
    top = {r for r in every if not any(len(items(o)) > len(items(r)) and items(r) in parts(items(o)) for o in every)}
    assert top < every and any(r[1] > 1 for r in top)
    assert set(map(tuple, mine_sql(spark, tx, wide + " MAXIMAL", patterns="sequences").collect())) == top
    monkeypatch.setattr(mining, "MAX_SETS", 5)  # more than the driver may hold: tables
    assert set(map(tuple, mine_sql(spark, tx, sql, patterns="sequences").collect())) == want
    with pytest.raises(KeyError):
        mine_sql(spark, tx, sql, patterns="trees")
    assert mine_sql(spark, tx.limit(0), sql, patterns="sequences").count() == 0


def test_candidates_and_containment(spark, monkeypatch):
    assert sorted(sequences.next_sequences({(0,), (1,)})) == [(0, 0), (0, 1), (1, 0), (1, 1)]
    assert sorted(sequences.next_sequences({(0, 1), (1, 0), (0, 0)}, {(0, 1, 0), (0, 0, 1)})) == [(0, 0, 1), (0, 1, 0)]
    rows = spark.createDataFrame([(["a", "a"], ["a", "b", "a"]), (["a", "a"], ["a", "b"]), (["b", "a"], ["a", "b"]), ([], ["a"])], "p array<string>, i array<string>")
    assert [r[0] for r in rows.select(sequences.in_order(F.col("p"), F.col("i"))).collect()] == [True, False, False, True]
    monkeypatch.setattr(mining, "MAX_SETS", 3)
    with pytest.raises(TooManyItemsets):
        sequences.next_sequences({(0,), (1,)})


def test_kernel_steps(spark, monkeypatch):
    rows = some(5, (40, 30, 0, 9))
    monkeypatch.setattr(sequences, "STEP", 5)
    data = prepare(frame(spark, rows), Fr(1, 100), list("ABCD"), kind=PreparedSequences)
    asked = {d: [s for s in {tuple(data.vocab.index(x) for x in c) for t in rows["A"] for c in parts(t)}] for d in "ABCD"}
    got = sequences.count_sequences(data.tx, asked)
    for d in "ABCD":
        sup = Counter(c for t in rows[d] for c in parts(t))
        assert got[d].tolist() == [sup[tuple(data.vocab[i] for i in s)] for s in asked[d]]
    assert set(execute.PATTERNS) == {"itemsets", "sequences"}
