"""Sequences, the other down-closed kind of pattern, under the same plans as itemsets.

A transaction is an ordered list of items, repeats included. A pattern is a tuple of codes; a transaction holds it if the codes stand in it in
this order, gaps allowed. Every part of a held pattern (some codes left out) is held too, so bounded, joint and count calls mean the same as
for itemsets. A transaction is one row, so it must fit a task; many transactions of one dataset are many rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from crossfreq.functions.itemsets import SEPARATOR, drop_each, escape, escape_col
from crossfreq.operators import mining
from crossfreq.operators.frames import Kind
from crossfreq.operators.kernels import Itemset, scan
from crossfreq.operators.mining import Prepared, TooManyItemsets

#: Items that one step of the kernel works on; Arrow batches are gathered up to it.
STEP = 1 << 20


def in_order(pattern: Column, items: Column) -> Column:
    """Whether the elements of ``pattern`` stand in ``items`` in this order; the earliest place of each is taken."""
    met = F.aggregate(items, F.lit(0), lambda at, x: at + F.when((at < F.size(pattern)) & (F.get(pattern, at) == x), 1).otherwise(0))
    return met == F.size(pattern)


def next_sequences(frequent: set[Itemset], space: set[Itemset] | None = None) -> list[Itemset]:
    """Sequences one item longer all of whose parts are frequent: one without its first item goes on as another without its last."""
    starts: dict[Itemset, list[int]] = {}
    for s in frequent:
        starts.setdefault(s[:-1], []).append(s[-1])
    out = []
    for s in frequent:
        for x in starts.get(s[1:], ()):
            c = (*s, x)
            if (space is None or c in space) and all(c[:i] + c[i + 1 :] in frequent for i in range(1, len(c) - 1)):
                out.append(c)
                if len(out) > mining.MAX_SETS:
                    raise TooManyItemsets(f"more than {mining.MAX_SETS} candidates of {len(c)} items; raise the level, set max_len or use the table calls")
    return out


def _once(tx: DataFrame, lists: list[tuple[str, list[Itemset]]]) -> list[tuple[int, int, int]]:
    """One pass: ``(list, candidate, count)``. Candidates are walked in order, so what two have in common at the start is matched once."""
    order = [sorted(range(len(c)), key=c.__getitem__) for _, c in lists]
    plan = tx.sparkSession.sparkContext.broadcast([(ds, o, [c[i] for i in o]) for (ds, c), o in zip(lists, order, strict=True)])  # at most PASS candidates

    def steps(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
        held, size = [], 0
        for b in batches:
            held.append(b)
            size += len(b.column("items").flatten())
            if size >= STEP:
                yield pa.Table.from_batches(held).combine_chunks()
                held, size = [], 0
        if held:
            yield pa.Table.from_batches(held).combine_chunks()

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums = [np.zeros(len(o), np.int64) for _, o, _ in plan.value]
        for step in steps(batches):
            for b in step.to_batches():
                names = np.array(b.column("ds").to_pylist(), dtype=object)
                ends = b.column("items").offsets.to_numpy()
                flat, ends = b.column("items").flatten().to_numpy(zero_copy_only=False), ends - ends[0]
                w = b.column("w").to_numpy(zero_copy_only=False)
                by_item = np.argsort(flat, kind="stable")
                kinds, first = np.unique(flat[by_item], return_index=True)
                places = dict(zip(kinds.tolist(), np.split(by_item, first[1:]), strict=True))
                none = np.empty(0, np.int64)
                for k, (ds, o, cands) in enumerate(plan.value):
                    rows = np.flatnonzero(names == ds)
                    if not len(rows):
                        continue
                    walked, before = [(rows, ends[rows])], ()
                    for i, c in zip(o, cands, strict=True):
                        same = 0
                        while same < min(len(c), len(before)) and c[same] == before[same]:
                            same += 1
                        del walked[same + 1 :]
                        for x in c[same:]:
                            rows, start = walked[-1]
                            own = places.get(x, none)
                            at = np.searchsorted(own, start)
                            hit = at < len(own)
                            rows, at = rows[hit], own[at[hit]]
                            inside = at < ends[rows + 1]
                            walked.append((rows[inside], at[inside] + 1))
                        sums[k][i] += w[walked[-1][0]].sum()
                        before = c
        for k, s in enumerate(sums):
            some = np.flatnonzero(s)
            for i in range(0, len(some), 65536):
                got = some[i : i + 65536]
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(got), k, np.int32)), pa.array(got.astype(np.int64)), pa.array(s[got])], names=["k", "c", "n"])

    parts = tx.select("ds", "items", "w").mapInArrow(kernel, "k int, c long, n long")
    total = parts.groupBy("k", "c").agg(F.sum("n").alias("n")).toPandas()  # a row for each candidate
    return list(zip(total["k"], total["c"], total["n"], strict=True))


def count_sequences(tx: DataFrame, wanted: dict[str, list[Itemset]]) -> dict[str, np.ndarray]:
    """Counts of ``wanted[ds]`` in each dataset of ``tx(ds, items, w)``; one pass for all of them."""
    return scan(tx, wanted, _once)


def longer_sequences(frequent: DataFrame) -> DataFrame:
    """``next_sequences`` with tables."""
    k = F.size("itemset")
    heads = frequent.select("itemset", F.slice(F.col("itemset"), F.lit(2), k - 1).alias("_meet"))
    tails = frequent.select(F.slice(F.col("itemset"), F.lit(1), k - 1).alias("_meet"), F.element_at("itemset", -1).alias("_next"))
    joined = heads.join(tails, "_meet").select(F.concat("itemset", F.array("_next")).alias("itemset"))
    parts = joined.select("itemset", F.explode(drop_each(F.col("itemset"))).alias("_part"))
    known = parts.join(frequent.select(F.col("itemset").alias("_part")), "_part", "left_semi")
    return known.groupBy("itemset").agg(F.count("*").alias("_n")).where(F.col("_n") == F.size("itemset")).select("itemset")


def sequence_pairs(tx: DataFrame, datasets: list[str], items: int) -> DataFrame:
    """Every ordered pair that occurs, with counts: a row holds one if the first place of its first item is before the last place of the other."""
    places = F.transform(F.array_distinct("items"), lambda x: F.struct(x.alias("x"), F.array_position("items", x).alias("first"), (F.size("items") + 1 - F.array_position(F.reverse("items"), x)).alias("last")))
    rows = tx.where(F.col("ds").isin(datasets)).select("ds", "w", places.alias("p")).select("ds", "w", "p", F.explode("p").alias("a"))
    both = rows.select("ds", "w", "a", F.explode("p").alias("b")).where("a.first < b.last")
    sums = [F.coalesce(F.sum(F.when(F.col("ds") == d, F.col("w"))), F.lit(0)).alias(d) for d in datasets]
    return both.groupBy(F.col("a.x").alias("_a"), F.col("b.x").alias("_b")).agg(*sums)


def sequence_text(labels: Column) -> Column:
    """Labels in their order; ``labels``: array of ``pos, item``."""
    return F.array_join(F.transform(F.array_sort(labels), lambda x: escape_col(x["item"])), SEPARATOR)


SEQUENCES = Kind(count_sequences, longer_sequences, sequence_pairs, sequence_text)


@dataclass
class PreparedSequences(Prepared):
    """Encoded ordered transactions: ``items`` keep their order and repeats."""

    ordered = True

    def extend(self, frequent, space=None):
        return next_sequences(frequent, space)

    def text(self, s: Itemset) -> str:
        return SEPARATOR.join(escape(self.vocab[i]) for i in s)

    def pairs(self, asks):
        return None  # listed as candidates like the longer ones

    def scanner(self):
        return count_sequences
