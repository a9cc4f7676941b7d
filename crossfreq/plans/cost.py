"""A cost model that looks at the data: how many single items and pairs reach each level in a bounded sample of transactions.

The published engine ranks calls by their levels only. Here the work of an independent call is estimated by the pairs it would give out, from
a hash-ordered sample of ``rows`` transactions a dataset. It chooses among plans and never touches an answer.
"""

from __future__ import annotations

from fractions import Fraction
from itertools import combinations

from pyspark.sql import functions as F

from crossfreq.functions.levels import reaches
from crossfreq.operators.mining import Prepared
from crossfreq.plans.grid import ThresholdGrid
from crossfreq.plans.strategies import Cover, support_level_cost


class SampledCost:
    """``cost(grid, cover)``: least estimated output first; ties as by level."""

    def __init__(self, data: Prepared, rows: int = 20_000, items: int = 300):
        self.profile: dict[str, tuple[int, list[int]]] = {}
        self.data = data
        share = {d: min(1.0, rows / n) if n else 1.0 for d, n in data.sizes.items()}
        kept = None
        for d, p in share.items():  # the same rows at each run, whatever the partitions
            c = (F.col("ds") == d) & (F.pmod(F.xxhash64("items"), F.lit(1_000_000)) < int(p * 1_000_000))
            kept = c if kept is None else kept | c
        sample = data.tx.where(kept)
        sizes = {r["ds"]: int(r["n"]) for r in sample.groupBy("ds").agg(F.sum("w").alias("n")).collect()}  # a row for each dataset
        part = Prepared(sample, sizes, data.vocab, data.single, data.kernel)
        for d in data.sizes:
            top = sorted(data.single.get(d, {}), key=lambda i: -data.single[d][i])[:items]
            pairs = [tuple(sorted(p)) for p in combinations(top, 2)]
            counts = part.count({d: pairs})[d] if pairs and sizes.get(d) else []
            self.profile[d] = (max(1, sizes.get(d, 0)), counts)

    def output(self, ds: str, alpha: Fraction) -> int:
        """Estimated single items and pairs that reach ``alpha``."""
        n, pairs = self.profile[ds]
        singles = sum(reaches(c, self.data.sizes[ds], alpha) for c in self.data.single.get(ds, {}).values())
        return singles + sum(reaches(c, n, alpha) for c in pairs)

    def __call__(self, grid: ThresholdGrid, cover: Cover) -> tuple:
        return (sum(self.output(d, a) for d, a in cover.items()), *support_level_cost(grid, cover))
