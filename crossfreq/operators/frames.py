"""The mining calls with tables only: candidates, counts and results stay distributed, whatever their number.

For answers too large for the driver. Itemsets are sorted arrays of codes; a view has a nullable count column for each dataset. Candidates go to
the data in chunks of at most ``CHUNK``, so the driver holds one chunk at a time and only counts move; pairs are counted without candidates.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from fractions import Fraction
from functools import reduce

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from crossfreq.functions.itemsets import all_subsets, drop_each, itemset_text
from crossfreq.functions.levels import reaches_col
from crossfreq.operators.kernels import pair_counts, scan
from crossfreq.session import cut

#: Candidates that are counted in one pass over the data.
CHUNK = 500_000


def counted(tx: DataFrame, candidates: DataFrame, datasets: list[str], passes: Column | None = None, count: Callable = scan) -> DataFrame:
    """``itemset`` and a count column for each dataset (zeros too), of the candidates that ``passes`` lets through."""
    candidates = cut(candidates.select("itemset"))
    chunks = -(-candidates.count() // CHUNK)
    rows = tx.where(F.col("ds").isin(datasets))
    schema = "itemset array<int>, " + ", ".join(f"`{d}` long" for d in datasets)
    out = [tx.sparkSession.createDataFrame([], schema)]
    for i in range(chunks):
        part = candidates.where(F.pmod(F.xxhash64("itemset"), F.lit(chunks)) == i) if chunks > 1 else candidates
        sets = [tuple(map(int, s)) for s in part.toPandas()["itemset"]]  # about CHUNK of them
        got = count(rows, {d: sets for d in datasets})
        table = pa.table({"itemset": pa.array([list(s) for s in sets], pa.list_(pa.int32())), **{d: pa.array(got[d], pa.int64()) for d in datasets}})
        told = tx.sparkSession.createDataFrame(table, schema)
        out.append(cut(told.where(passes) if passes is not None else told))
    return reduce(DataFrame.unionByName, out[1:] or out)


def longer(frequent: DataFrame) -> DataFrame:
    """Candidates one item longer: pairs with a common beginning, all of whose parts are frequent."""
    k = F.size("itemset")
    heads = frequent.select("itemset", F.slice(F.col("itemset"), F.lit(1), k - 1).alias("_head"), F.element_at("itemset", -1).alias("_last"))
    other = heads.select("_head", F.col("_last").alias("_next"))
    joined = heads.join(other, "_head").where("_last < _next").select(F.concat("itemset", F.array("_next")).alias("itemset"))
    parts = joined.select("itemset", F.explode(drop_each(F.col("itemset"))).alias("_part"))
    known = parts.join(frequent.select(F.col("itemset").alias("_part")), "_part", "left_semi")
    return known.groupBy("itemset").agg(F.count("*").alias("_n")).where(F.col("_n") == F.size("itemset")).select("itemset")


@dataclass(frozen=True)
class Kind:
    """What the calls ask of a kind of pattern: counts of candidates, candidates one item longer, pairs that occur, and a pattern's text."""

    count: Callable[[DataFrame, dict], dict]
    longer: Callable[[DataFrame], DataFrame]
    pairs: Callable[[DataFrame, list[str], int], DataFrame]
    text: Callable[[Column], Column]


ITEMSETS = Kind(scan, longer, lambda tx, datasets, items: pair_counts(tx, dict.fromkeys(datasets), items), lambda labels: itemset_text(F.transform(labels, lambda x: x["item"])))


def mine(tx: DataFrame, demands: dict[str, Fraction], sizes: dict[str, int], space: DataFrame | None = None, max_len: int | None = None, items: int | None = None, kind: Kind = ITEMSETS) -> DataFrame:
    """Solo, joint and (with ``space``) bounded mine; at level 0 the counts of the whole space. ``items``: codes are below it."""
    datasets = list(demands)
    passes = F.lit(True)
    for d, a in demands.items():
        passes = passes & reaches_col(F.col(d), sizes[d], a)
    if space is not None:
        short = space.select("itemset") if max_len is None else space.select("itemset").where(F.size("itemset") <= max_len)
        return counted(tx, short, datasets, None if all(a == 0 for a in demands.values()) else passes, kind.count)
    own = tx.where(F.col("ds").isin(datasets))
    level = counted(tx, own.select(F.explode("items").alias("_i")).distinct().select(F.array("_i").alias("itemset")), datasets, passes, kind.count)
    out, k = level, 1
    if items is None:
        items = 1 + (own.agg(F.max(F.array_max("items"))).first()[0] or 0)
    while (max_len is None or k < max_len) and level.limit(1).count():
        k += 1
        if k == 2:
            level = cut(kind.pairs(tx, datasets, items).where(passes).select(F.array("_a", "_b").alias("itemset"), *datasets))
        else:
            level = counted(tx, kind.longer(level.select("itemset")), datasets, passes, kind.count)
        out = out.unionByName(level)
    return out


def closure(view: DataFrame) -> DataFrame:
    """The least down-closed table that holds the view's itemsets."""
    return view.select(F.explode(all_subsets(F.col("itemset"))).alias("itemset")).distinct()
