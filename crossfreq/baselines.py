"""Baselines for two datasets: mine both and intersect, or mine one and check the other."""

from __future__ import annotations

from fractions import Fraction

from crossfreq.functions.levels import reaches
from crossfreq.operators.kernels import Itemset
from crossfreq.operators.mining import Prepared, count_support, mine_solo


def two_way(data: Prepared, a: str, b: str, alpha: Fraction, first: str = "both", max_len: int | None = None) -> dict[Itemset, dict[str, int]]:
    """Itemsets frequent in both. ``first``: ``both`` (two solo mines), or the dataset that is mined and whose sets are counted in the other."""
    if first == "both":
        x, y = mine_solo(data, a, alpha, max_len), mine_solo(data, b, alpha, max_len)
    elif first in (a, b):
        seed, other = (a, b) if first == a else (b, a)
        mined = mine_solo(data, seed, alpha, max_len)
        counts = {s: n for s, n in count_support(data, other, set(mined)).items() if reaches(n, data.sizes[other], alpha)}
        x, y = (mined, counts) if seed == a else (counts, mined)
    else:
        raise ValueError(f"first must be {a}, {b} or both")
    return {s: {a: x[s], b: y[s]} for s in x if s in y}
