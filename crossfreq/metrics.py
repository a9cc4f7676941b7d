"""Measures of a run: calls, counted pairs, repeated and unnecessary work, selectivity, plan space, speed-up."""

from __future__ import annotations

from collections import Counter

from pyspark.sql import DataFrame

from crossfreq.execute import Answer
from crossfreq.functions.levels import reaches
from crossfreq.plans.strategies import enumerate_covers


def waste(answer: Answer) -> dict[str, int]:
    """``counted``: pairs of itemset and dataset that calls gave out; ``repetitive``: those given again;
    ``unnecessary``: different pairs whose itemset is not in the answer; ``max_times``: most often a pair was given."""
    times = Counter((s, d) for _, _, d, sets in answer.trace.rows for s in sets)
    inside = set(answer.itemsets())
    return {
        "rows": len(inside),
        "counted": sum(times.values()),
        "repetitive": sum(n - 1 for n in times.values()),
        "unnecessary": sum(s not in inside for s, _ in times),
        "max_times": max(times.values(), default=0),
    }


def plan_stats(answer: Answer) -> dict[str, int]:
    return answer.plan.counts() | {"calls": len(answer.plan.calls), "waves": 1 + max((c.wave for c in answer.plan.calls), default=-1), "passes": answer.trace.passes}


def plan_space(answer: Answer) -> dict[str, int]:
    """The closed bound on the number of plans and the covers that exist."""
    return {"bound": answer.grid.plan_space_bound(), "covers": sum(1 for _ in enumerate_covers(answer.grid))}


def intersection_ratio(naive_sets: int, rows: int) -> float | None:
    """How much smaller the answer is than the separate frequent sets together."""
    return naive_sets / rows if rows else None


def separate_sets(answer: Answer) -> int:
    """Itemsets of the lowest-level solo call of each dataset (of a naive or dedup run)."""
    best: dict[str, int] = {}
    for _, call, d, sets in answer.trace.rows:
        if call.kind == "solo":
            best[d] = max(best.get(d, 0), len(sets))
    return sum(best.values())


def demo_sets(answer: Answer, a: str, b: str) -> dict[str, int]:
    """Sizes behind the push-down demo: frequent in ``b``, in both, and counted in ``b`` for nothing by a separate call."""
    level = {d: min(lv for c in answer.grid.columns for e, lv in c.items() if e == d) for d in (a, b)}
    ok = lambda s, d: d in answer.known[s] and reaches(answer.known[s][d], answer.data.sizes[d], level[d])
    in_b = [s for s in answer.known if ok(s, b)]
    both = [s for s in in_b if ok(s, a)]
    return {"in_b": len(in_b), "in_both": len(both), "b_only": len(in_b) - len(both)}


def report(spark, rows: list[dict]) -> DataFrame:
    """A table of measures, one row each."""
    names = list(dict.fromkeys(k for r in rows for k in r))
    kind = lambda k: "string" if any(isinstance(r.get(k), str) for r in rows) else "double" if any(isinstance(r.get(k), float) for r in rows) else "long"
    return spark.createDataFrame([tuple(r.get(k) for k in names) for r in rows], ", ".join(f"`{k}` {kind(k)}" for k in names))


def speedup(seconds: dict[str, float], base: str = "naive") -> dict[str, float]:
    """Ratios of wall seconds to a baseline's."""
    return {k: seconds[base] / v for k, v in seconds.items() if v}


def job_stats(spark, label: str, run) -> dict[str, int]:
    """Jobs, stages and tasks that ``run()`` takes, and the bytes that its stages read, shuffle and spill, by Spark's status store."""
    sc = spark.sparkContext
    sc.setJobGroup(label, label)
    try:
        run()
    finally:
        sc.setLocalProperty("spark.jobGroup.id", None)
    tracker, store = sc.statusTracker(), sc._jsc.sc().statusStore()
    jobs = tracker.getJobIdsForGroup(label)
    stages = {s for j in jobs if (info := tracker.getJobInfo(j)) for s in info.stageIds}
    done = {s: i.numTasks for s in stages if (i := tracker.getStageInfo(s)) and i.numCompletedTasks}
    out = {"jobs": len(jobs), "stages": len(done), "tasks": sum(done.values()), "input_bytes": 0, "shuffle_bytes": 0, "spill_bytes": 0}
    for s in done:
        data = store.lastStageAttempt(s)
        out["input_bytes"] += data.inputBytes()
        out["shuffle_bytes"] += data.shuffleWriteBytes()
        out["spill_bytes"] += data.diskBytesSpilled()
    return out
