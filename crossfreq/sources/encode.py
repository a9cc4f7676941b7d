"""From labelled transactions to what the kernels read: vocabulary, codes, trimmed and compacted rows."""

from __future__ import annotations

from collections.abc import Iterator
from fractions import Fraction

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from crossfreq.functions.levels import least_count
from crossfreq.operators.mining import Prepared, TooManyItemsets
from crossfreq.session import cut

#: Items that the driver and the workers may hold. Only items that reach the query's least level count.
MAX_ITEMS = 2_000_000
#: Transactions of a part of the encoded rows, on average: a pass over them is a task for each part.
PART_ROWS = 1 << 18


def item_counts(tx: DataFrame, ordered: bool = False) -> DataFrame:
    """``ds, item, cnt``; the row with a null item has the dataset's number of transactions. One pass, pre-aggregated. ``ordered``: items may repeat."""
    return tx.select("ds", F.explode(F.concat(F.array_distinct("items") if ordered else F.col("items"), F.array(F.lit(None).cast("string")))).alias("item")).groupBy("ds", "item").agg(F.count("*").alias("cnt"))


def vocabulary(tx: DataFrame) -> DataFrame:
    """``item, code, cnt``: codes by falling count, ties by label.

    Items are dealt to partitions by ranges of that order and numbered inside them; no task orders the whole vocabulary.
    """
    counts = tx.select(F.explode("items").alias("item")).groupBy("item").agg(F.count("*").alias("cnt"))
    return numbered(counts, F.desc("cnt"), F.col("item")).select("item", "code", "cnt")


def numbered(rows: DataFrame, *order: Column) -> DataFrame:
    """``rows`` with ``code``, their place (from 0) in a total order, by ranges of it; the driver sees a row for each partition."""
    dealt = rows.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_at", F.monotonically_increasing_id())
    dealt = cut(dealt)
    part, place = F.shiftright("_at", 33), F.col("_at").bitwiseAND(F.lit((1 << 33) - 1))
    sizes = sorted((r["p"], r["n"]) for r in dealt.groupBy(part.alias("p")).agg(F.count("*").alias("n")).collect())
    starts, at = [], 0
    for p, n in sizes:
        starts.append((p, at))
        at += n
    base = rows.sparkSession.createDataFrame(starts, "_p long, _base long")
    out = dealt.withColumn("_p", part).join(F.broadcast(base), "_p")  # a row for each partition
    return out.withColumn("code", (F.col("_base") + place).cast("int")).drop("_p", "_base", "_at")


def compact(tx: DataFrame) -> DataFrame:
    """Equal transactions of a dataset become one with a weight."""
    return tx.groupBy("ds", "items").agg(F.sum("w").alias("w"))


def encode(tx: DataFrame, labels: list[str], ordered: bool = False) -> DataFrame:
    """``ds, items array<int>, w``: labels to their places in ``labels``; others are trimmed, rows left empty dropped. Codes are sorted unless ``ordered``."""
    known = tx.sparkSession.sparkContext.broadcast(labels)  # at most MAX_ITEMS

    def batches(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        place = {x: i for i, x in enumerate(known.value)}  # once a task
        for b in it:
            lists = b.column("items")
            words = lists.flatten().dictionary_encode()
            own = np.array([place.get(x, -1) for x in words.dictionary.to_pylist()], np.int64)  # each label of the batch once
            codes, row = own[words.indices.to_numpy(zero_copy_only=False)] if len(own) else np.empty(0, np.int64), pc.list_parent_indices(lists).to_numpy(zero_copy_only=False)
            hit = codes >= 0
            codes, row = codes[hit], row[hit]
            order = np.arange(len(codes)) if ordered else np.lexsort((codes, row))
            rows, counts = np.unique(row, return_counts=True)
            ends = pa.array(np.concatenate(([0], np.cumsum(counts))).astype(np.int32))
            items = pa.ListArray.from_arrays(ends, pa.array(codes[order].astype(np.int32)))
            yield pa.RecordBatch.from_arrays([b.column("ds").take(pa.array(rows)), items, pa.array(np.ones(len(rows), np.int64))], names=["ds", "items", "w"])

    return tx.select("ds", "items").mapInArrow(batches, "ds string, items array<int>, w long")


def frequent_items(counts: DataFrame, sizes: dict[str, int], least: Fraction) -> DataFrame:
    """``item`` of those that reach the level in some dataset."""
    enough = F.lit(False)
    for d, n in sizes.items():
        enough = enough | (F.col("ds") == d) & (F.col("cnt") >= max(1, least_count(n, least)))
    return counts.where("item is not null").where(enough).select("item").distinct()


def dataset_sizes(counts: DataFrame, datasets: list[str] | None) -> dict[str, int]:
    sizes = {r["ds"]: int(r["cnt"]) for r in counts.where("item is null").collect()}  # a row for each dataset
    return {d: sizes.get(d, 0) for d in (datasets or sorted(sizes))}


def prepare(tx: DataFrame, least: Fraction, datasets: list[str] | None = None, squeeze: bool = False, kernel: str = "auto", kind: type[Prepared] = Prepared) -> Prepared:
    """Encode transactions for queries whose levels above 0 are at least ``least``.

    An item that stays below that in every dataset can't be in any answer. The source is read twice, for the vocabulary and for the codes, and
    never kept; the encoded rows, a few per cent of it, stay in memory and on disk for the calls that follow (``release`` gives them back).
    """
    if datasets:
        tx = tx.where(F.col("ds").isin(datasets))
    tx = tx.select("ds", "items")
    counts = item_counts(tx, kind.ordered).persist(StorageLevel.MEMORY_AND_DISK)
    try:
        sizes = dataset_sizes(counts, datasets)
        kept = frequent_items(counts, sizes, least)
        if kept.limit(MAX_ITEMS + 1).count() > MAX_ITEMS:
            raise TooManyItemsets(f"more than {MAX_ITEMS} items reach the least level")
        rows = counts.join(F.broadcast(kept), "item").collect()  # a row for each dataset and kept item
    finally:
        counts.unpersist()
    total: dict[str, int] = {}
    for r in rows:
        total[r["item"]] = total.get(r["item"], 0) + int(r["cnt"])
    labels = sorted(total, key=lambda i: (-total[i], i))
    code = {x: i for i, x in enumerate(labels)}
    single: dict[str, dict[int, int]] = {d: {} for d in sizes}
    for r in rows:
        single[r["ds"]][code[r["item"]]] = int(r["cnt"])
    coded = encode(tx, labels, kind.ordered)
    # no shuffle: a task reads several small parts one after the other; a cached plan keeps its number of parts, and each pass would start so many workers
    parts = max(tx.sparkSession.sparkContext.defaultParallelism, -(-sum(sizes.values()) // PART_ROWS))
    coded = (compact(coded) if squeeze else coded).coalesce(parts).persist(StorageLevel.MEMORY_AND_DISK)
    return kind(coded, sizes, labels, single, kernel, parts=parts)


def prepare_tables(tx: DataFrame, least: Fraction, datasets: list[str] | None = None, kind: type[Prepared] = Prepared) -> Prepared:
    """As ``prepare`` for any number of items: codes by a join with a vocabulary table, for the calls of ``operators.frames`` only.

    Needs ``tid``, unique in its dataset. Adaptive execution splits the join on hot items; rows are put together again by transaction.
    """
    if datasets:
        tx = tx.where(F.col("ds").isin(datasets))
    counts = cut(item_counts(tx, kind.ordered))
    sizes = dataset_sizes(counts, datasets)
    kept = frequent_items(counts, sizes, least)
    labels = cut(numbered(counts.where("item is not null").join(kept, "item", "left_semi").groupBy("item").agg(F.sum("cnt").alias("cnt")), F.desc("cnt"), F.col("item")).select("code", "item"))
    rows = tx.select("ds", "tid", F.posexplode("items").alias("pos", "item")).join(labels, "item")
    codes = F.transform(F.array_sort(F.collect_list(F.struct("pos", "code"))), lambda x: x["code"]) if kind.ordered else F.array_sort(F.collect_list("code"))
    coded = rows.groupBy("ds", "tid").agg(codes.alias("items")).select("ds", "items", F.lit(1).cast("long").alias("w"))
    return kind(cut(coded), sizes, [], {}, labels=labels)


def release(data: Prepared) -> None:
    data.tx.unpersist()
    if data.bits is not None:
        data.bits.unpersist()
