"""Runs plans and puts answers together."""

from __future__ import annotations

import time
from dataclasses import dataclass, field
from fractions import Fraction

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from crossfreq.functions.itemsets import contains_all, escape_col
from crossfreq.functions.levels import reaches
from crossfreq.operators import algebra, frames
from crossfreq.operators.kernels import Itemset
from crossfreq.operators.mining import Prepared, Task, TooManyItemsets, mine_many
from crossfreq.operators.relational import subset_join
from crossfreq.operators.sequences import SEQUENCES, PreparedSequences, in_order
from crossfreq.plans.conditions import Clause, Limits, MineQuery, compile_query, terms
from crossfreq.plans.grid import ThresholdGrid
from crossfreq.plans.parser import parse_query
from crossfreq.plans.strategies import Call, Plan, make_plan, support_level_cost
from crossfreq.session import cut
from crossfreq.sources.encode import prepare, prepare_tables, release

Known = dict[Itemset, dict[str, int]]
#: Kinds of pattern that a query can ask for.
PATTERNS: dict[str, type[Prepared]] = {"itemsets": Prepared, "sequences": PreparedSequences}


@dataclass
class Trace:
    """What each call gave out: ``(number, call, dataset, itemsets)``."""

    rows: list[tuple[int, Call, str, list[Itemset]]] = field(default_factory=list)
    passes: int = 0
    seconds: float = 0.0
    #: Candidates and frequent sets by length: ``(number, call, length, candidates, frequent)``.
    lengths: list[tuple[int, Call, int, int, int]] = field(default_factory=list)


@dataclass
class Answer:
    query: MineQuery
    clauses: list[Clause]
    grid: ThresholdGrid
    plan: Plan
    known: Known
    trace: Trace
    data: Prepared

    def holds(self, s: Itemset) -> bool:
        counts, sizes = self.known[s], self.data.sizes
        reach = lambda d, a: reaches(counts.get(d, 0), sizes[d], a) and (a == 0 or sizes[d] > 0)
        return any(c.holds(reach) for c in self.clauses)

    def itemsets(self) -> list[Itemset]:
        return [s for s in self.known if self.holds(s)]

    def frame(self, nulls: str = "canonical") -> DataFrame:
        """``itemset, len`` and a nullable count for each dataset. ``nulls="as_known"`` shows whatever the plan counted."""
        names, spark = self.query.datasets, self.data.tx.sparkSession
        rows = [(self.data.text(s), len(s), *[self.known[s].get(d) for d in names]) for s in self.itemsets()]
        schema = "itemset string, len int, " + ", ".join(f"`{d}` long" for d in names)
        pdf = pd.DataFrame(rows, columns=["itemset", "len", *names], dtype=object)
        wide = spark.createDataFrame(rows if len(rows) < 20_000 else pdf, schema)
        sizes = {d: self.data.sizes[d] for d in names}
        out = algebra.residual_filter(wide, self.query.cond, sizes)
        return algebra.canonical_nulls(out, self.clauses, self.query.exact, sizes) if nulls == "canonical" else out


def _space(known: Known, sizes: dict[str, int], bound: tuple) -> set[Itemset]:
    """Itemsets that meet one of the alternatives, by the counts known so far."""
    return {s for s, c in known.items() if any(all(d in c and reaches(c[d], sizes[d], a) for d, a in part) for part in bound)}


def run_plan(data: Prepared, plan: Plan, clauses: list[Clause], max_len: int | None = None, mode: str = "auto", share: bool = True, reuse_counts: bool = False) -> tuple[Known, Trace]:
    """Run the calls wave by wave; the calls of a wave share each pass over the data unless ``share`` is off.

    ``reuse_counts``: bounded calls don't count again what is known (the trace then shows only what was counted).
    """
    known: Known = {}
    trace, before, start = Trace(), data.passes, time.perf_counter()

    def learn(number: int, call: Call, task: Task) -> None:
        for d, _ in call.demands:
            trace.rows.append((number, call, d, list(task.found)))
        for s, counts in task.found.items():
            known.setdefault(s, {}).update(counts)

    for wave in sorted({c.wave for c in plan.calls}):
        tasks = []
        for number, call in enumerate(plan.calls):
            if call.wave != wave:
                continue
            space = None if call.bound is None else _space(known, data.sizes, call.bound) if call.bound else _naive_space(data, known, clauses)
            if reuse_counts and space is not None and len(call.demands) == 1:
                ds = call.demands[0][0]
                space = {s for s in space if ds not in known.get(s, {})}
            tasks.append((number, call, Task(dict(call.demands), space)))
        if share:
            mine_many(data, [t for _, _, t in tasks], max_len, "onepass" if reuse_counts else mode)
        else:
            for _, _, t in tasks:
                mine_many(data, [t], max_len, mode)
        for number, call, task in tasks:
            learn(number, call, task)
            trace.lengths += [(number, call, k, n, m) for t, k, n, m in data.log if t is task]
        data.log.clear()
    trace.passes, trace.seconds = data.passes - before, time.perf_counter() - start
    return known, trace


def _naive_space(data: Prepared, known: Known, clauses: list[Clause]) -> set[Itemset]:
    """The down-closure of the answer, for counts that the separate calls didn't give."""
    reach = lambda c: lambda d, a: reaches(c.get(d, 0), data.sizes[d], a) and (a == 0 or data.sizes[d] > 0)
    return data.closure([s for s, c in known.items() if any(cl.holds(reach(c)) for cl in clauses)])


def run_query(data: Prepared, query: MineQuery, strategy: str | None = None, max_len: int | None = None, **options) -> Answer:
    """Compile, plan and run; all strategies give the same rows."""
    clauses, grid = compile_query(query)
    strategy = strategy or query.strategy or "joint_first"
    plan = make_plan(grid, strategy, clauses, query.exact, options.pop("naive_mode", "distinct_pair"), options.pop("cost", support_level_cost))
    options.setdefault("share", strategy != "naive")  # the baseline's calls know nothing of each other
    known, trace = run_plan(data, plan, clauses, max_len, **options)
    return Answer(query, clauses, grid, plan, known, trace, data)


def least_level(query: MineQuery) -> Fraction:
    """The least level above 0 in a query: no item below it everywhere can be in an answer."""
    return min((t.level for t in terms(query.cond) if t.level > 0), default=Fraction(1))


def run_tables(data: Prepared, query: MineQuery, strategy: str | None = None, max_len: int | None = None) -> DataFrame:
    """The same plans with distributed tables for candidates, spaces and results; for answers too large for the driver."""
    clauses, grid = compile_query(query)
    plan = make_plan(grid, strategy or query.strategy or "joint_first", clauses, query.exact)
    sizes = {d: data.sizes[d] for d in query.datasets}
    known: DataFrame | None = None
    kind = SEQUENCES if data.ordered else frames.ITEMSETS
    tx, items = data.tx, len(data.vocab) if data.labels is None else None
    met = lambda view, part: view.where(" and ".join(f"coalesce(`{d}`, -1) * {a.denominator} >= {a.numerator} * {sizes[d]}BD" if a else f"`{d}` is not null" for d, a in part)).select("itemset")
    for wave in sorted({c.wave for c in plan.calls}):
        views = [] if known is None else [known]
        for call in (c for c in plan.calls if c.wave == wave):
            space = None
            if call.bound:
                space = met(known, call.bound[0])
                for part in call.bound[1:]:
                    space = space.unionByName(met(known, part))
                space = space.distinct()
            elif call.bound == ():
                space = frames.closure(algebra.residual_filter(_all_columns(known, sizes), query.cond, sizes))
            views.append(frames.mine(tx, dict(call.demands), sizes, space, max_len, items, kind))
        known = cut(algebra.blend(*views))
    wide = _all_columns(known, sizes) if known is not None else tx.sparkSession.createDataFrame([], "itemset array<int>, " + ", ".join(f"`{d}` long" for d in sizes))
    wide = algebra.residual_filter(wide, query.cond, sizes)
    labels = data.labels if data.labels is not None else tx.sparkSession.createDataFrame(pd.DataFrame({"code": range(len(data.vocab)), "item": data.vocab}), "code int, item string")
    named = wide.select("itemset", F.posexplode("itemset").alias("pos", "code")).join(labels, "code").groupBy("itemset").agg(kind.text(F.collect_list(F.struct("pos", "item"))).alias("_text"))
    wide = wide.join(named, "itemset").select(F.col("_text").alias("itemset"), F.size("itemset").alias("len"), *sizes)
    return cut(algebra.canonical_nulls(wide, clauses, query.exact, sizes))


def _all_columns(view: DataFrame, sizes: dict[str, int]) -> DataFrame:
    return view.select("itemset", *[F.col(d) if d in view.columns else F.lit(None).cast("long").alias(d) for d in sizes])


def mine_sql(spark: SparkSession, tx: DataFrame, sql: str, strategy: str | None = None, max_len: int | None = None, kernel: str = "auto", nulls: str = "canonical", patterns: str = "itemsets") -> DataFrame:
    """Answer a query text over transactions ``ds, tid, items``: the engine's front door.

    ``patterns="sequences"``: items keep their order and may repeat, patterns are sequences; the answer has them in the same columns.
    Falls back to tables where the items or the itemsets are too many for the driver. Nothing stays cached.
    """
    query, kind = parse_query(sql), PATTERNS[patterns]
    compile_query(query)  # errors before any job
    tx, datasets, least = constrained(tx, query.limits), list(query.datasets), least_level(query)
    max_len = min((m for m in (max_len, query.limits.most) if m is not None), default=None)
    try:
        data = prepare(tx, least, datasets, kernel=kernel, kind=kind)
    except TooManyItemsets:
        out = run_tables(prepare_tables(tx, least, datasets, kind), query, strategy, max_len)
    else:
        try:
            out = run_query(data, query, strategy, max_len).frame(nulls)
        except TooManyItemsets:
            out = run_tables(data, query, strategy, max_len)
        finally:
            release(data)
    return finished(out, query.limits, kind.ordered)


def constrained(tx: DataFrame, limits: Limits) -> DataFrame:
    """Push what a query asks of the itemsets themselves into the transactions; dataset sizes stay as they are.

    Only transactions with all items that must be there can count; of items that may not be there none is kept.
    """
    if limits.holds:
        tx = tx.withColumn("items", F.when(contains_all(F.col("items"), F.array(*[F.lit(i) for i in limits.holds])), F.col("items")).otherwise(F.array().cast("array<string>")))
    if limits.within is not None:
        tx = tx.withColumn("items", F.filter("items", lambda x: x.isin(*limits.within)))
    if limits.without:
        tx = tx.withColumn("items", F.filter("items", lambda x: ~x.isin(*limits.without)))
    return tx


def finished(view: DataFrame, limits: Limits, ordered: bool = False) -> DataFrame:
    """What only the whole answer can tell: needed items, least length, and maximal patterns (no longer one of the answer holds them)."""
    if not (limits.holds or limits.least > 1 or limits.maximal):
        return view
    view = view.withColumn("items", F.split("itemset", r"(?<!\\)\|"))
    if limits.holds:
        view = view.where(contains_all(F.col("items"), F.array(*[escape_col(F.lit(i)) for i in limits.holds])))
    view = view.where(F.col("len") >= limits.least)
    if limits.maximal:
        over = subset_join(view, view)
        over = over.where(in_order(F.col("small_items"), F.col("large_items"))) if ordered else over
        view = view.join(over.select(F.col("small_items").alias("items")).distinct(), "items", "left_anti")
    return view.drop("items")
