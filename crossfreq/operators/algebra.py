"""The algebra on support views: tables with a key column and a nullable count column for each dataset; null means unknown."""

from __future__ import annotations

from fractions import Fraction
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from crossfreq.functions.levels import reaches_col
from crossfreq.plans.conditions import And, AtLeast, Below, Clause, Condition, Not

KEY = "itemset"


def datasets_of(view: DataFrame, key: str = KEY) -> list[str]:
    return [c for c in view.columns if c != key]


def meet(*views: DataFrame, key: str = KEY) -> DataFrame:
    """Itemsets in all views; of a column that several have, a count wins over null."""

    def two(a: DataFrame, b: DataFrame) -> DataFrame:
        shared = [c for c in datasets_of(a, key) if c in b.columns]
        b = b.select(key, *[F.col(c).alias(f"_r_{c}") if c in shared else F.col(c) for c in datasets_of(b, key)])
        joined = a.join(b, key)
        return joined.select(key, *[F.coalesce(c, f"_r_{c}").alias(c) if c in shared else F.col(c) for c in datasets_of(a, key)], *[c for c in datasets_of(b, key) if not c.startswith("_r_")])

    return reduce(two, views)


def blend(*views: DataFrame, key: str = KEY) -> DataFrame:
    """Itemsets in any view, null where a view doesn't know; one union and one shuffle however many views there are."""
    every = list(dict.fromkeys(c for v in views for c in datasets_of(v, key)))
    stacked = reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), views)
    return stacked.groupBy(key).agg(*[F.max(c).alias(c) for c in every])


def keep(view: DataFrame, ds: str, alpha: Fraction, n: int) -> DataFrame:
    """Rows whose support in ``ds`` reaches ``alpha``: a result at a lower level serves a higher one."""
    return view.where(reaches_col(F.col(ds), n, alpha))


def can_serve(have: tuple[dict[str, Fraction], frozenset | None], want: tuple[dict[str, Fraction], frozenset | None]) -> bool:
    """Whether a result (levels, space) holds another: the same datasets, no higher level, no smaller space."""
    return set(have[0]) == set(want[0]) and all(have[0][d] <= a for d, a in want[0].items()) and (have[1] is None or want[1] is not None and want[1] <= have[1])


def serve(view: DataFrame, want: dict[str, Fraction], sizes: dict[str, int], space: DataFrame | None = None, key: str = KEY) -> DataFrame:
    """A higher-level or more bounded result out of ``view``."""
    for d, a in want.items():
        view = keep(view, d, a, sizes[d])
    return view if space is None else view.join(space.select(key), key, "left_semi")


def rare_in(view: DataFrame, frequent: DataFrame, key: str = KEY) -> DataFrame:
    """Rows that aren't frequent elsewhere; the complement itself is never made."""
    return view.join(frequent.select(key), key, "left_anti")


def condition_column(cond: Condition, sizes: dict[str, int]) -> Column:
    """The condition over a wide view; an unknown count is below every level above 0."""
    match cond:
        case AtLeast(ds, a):  # nothing is frequent in a dataset without transactions
            return F.lit(a == 0) if not sizes[ds] else reaches_col(F.coalesce(F.col(ds), F.lit(0)), sizes[ds], a)
        case Below(ds, a):
            return ~condition_column(AtLeast(ds, a), sizes)
        case Not(p):
            return ~condition_column(p, sizes)
    parts = [condition_column(p, sizes) for p in cond.parts]
    return reduce((lambda a, b: a & b) if isinstance(cond, And) else (lambda a, b: a | b), parts)


def residual_filter(view: DataFrame, cond: Condition, sizes: dict[str, int]) -> DataFrame:
    """The query's own condition, checked at the end on the known counts."""
    return view.where(condition_column(cond, sizes))


def canonical_nulls(view: DataFrame, clauses: list[Clause], exact: frozenset[str], sizes: dict[str, int]) -> DataFrame:
    """Show a count only where the query implies one: the dataset is exact, or a clause that the row meets demands it.

    Which other counts are known depends on the plan; without them all plans give the same rows.
    """
    met = {i: condition_column(And(tuple([AtLeast(d, a) for d, a in c.pos.items()] + [Below(d, a) for d, a in c.neg.items()])), sizes) for i, c in enumerate(clauses)}
    out = []
    for d in sizes:
        if d in exact:
            out.append(F.col(d))
            continue
        shown = [met[i] for i, c in enumerate(clauses) if d in c.pos]
        out.append(F.when(reduce(lambda a, b: a | b, shown), F.col(d)).alias(d) if shown else F.lit(None).cast("long").alias(d))
    return view.select(*[c for c in view.columns if c not in sizes], *out)


