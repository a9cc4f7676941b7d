"""Counting kernels: how often do given itemsets occur in each dataset? All are exact.

``scan``        candidates go to the data; an Arrow batch becomes bit rows per item, an itemset is the AND of its rows. Only sums move.
``blocks``      the same idea in plain expressions: 64 transactions a BIGINT per item, bit_and over a candidate's items, bit_count.
``prefix_join`` transactions joined to candidates on the first item; the rest is tested in the row. No bits, no Python.

``pair_counts`` needs no candidates: it counts the pairs that occur, where listing all pairs of a wide vocabulary would cost more.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

Itemset = tuple[int, ...]
#: Cells of the bit matrix that one batch builds at a time, and bytes of candidates' rows at a time.
MATRIX, GATHER = 32 << 20, 16 << 20
#: Candidates that go out in one pass; more go out in several.
PASS = 1_000_000
#: Items up to which transactions are kept as bit rows for all passes, and partial counts that the driver adds up without a shuffle.
PACKED, DIRECT = 256, 1 << 18
#: Different pairs that a task holds before it gives out partial counts.
HELD = 4_000_000


def bit_rows(rows: np.ndarray, items: np.ndarray, n: int, width: int) -> np.ndarray:
    """Row ``i``: which of ``n`` transactions hold item ``i``, as 64-bit words. ``rows`` and ``items``: the pairs."""
    words = -(-n // 64)
    dense = np.zeros((width, words * 64), np.uint8)
    dense[items, rows] = 1
    return np.packbits(dense, axis=1, bitorder="little").view("<u8")


def bits_of(items: np.ndarray, rows: np.ndarray, n: int, width: int) -> np.ndarray:
    """``bit_rows`` of many transactions, made in steps of ``MATRIX`` cells; ``rows`` must be sorted."""
    step, parts = max(64, MATRIX // max(1, width) // 64 * 64), []
    for s in range(0, n, step):
        a, b = np.searchsorted(rows, [s, s + step])
        parts.append(bit_rows(rows[a:b] - s, items[a:b], min(step, n - s), width))
    return np.hstack(parts) if parts else np.zeros((width, 0), np.uint64)


def count_bits(bits: np.ndarray, candidates: np.ndarray, weights: np.ndarray | None) -> np.ndarray:
    """Sums of the transactions' weights that hold all items of each candidate (rows of ``candidates``)."""
    out = np.zeros(len(candidates), np.int64)
    planes = None
    if weights is not None:  # weights by binary digits: a popcount for each
        words = bits.shape[1] * 64
        planes = []
        for b in range(int(weights.max()).bit_length()):
            digit = np.zeros(words, np.uint8)
            digit[: len(weights)] = weights >> b & 1
            planes.append((b, np.packbits(digit, bitorder="little").view("<u8")))
    step = max(1, GATHER // max(1, bits.shape[1] * 8))
    for i in range(0, len(candidates), step):
        c = candidates[i : i + step]
        both = bits[c[:, 0]]
        for j in range(1, c.shape[1]):
            both &= bits[c[:, j]]
        if planes is None:
            out[i : i + step] = np.bitwise_count(both).sum(axis=1, dtype=np.int64)
        else:
            for b, plane in planes:
                out[i : i + step] += np.bitwise_count(both & plane).sum(axis=1, dtype=np.int64) << b
    return out


def _by_length(candidates: list[Itemset]) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """Places and arrays of the candidates of each length."""
    out: dict[int, tuple[list, list]] = {}
    for i, c in enumerate(candidates):
        at, rows = out.setdefault(len(c), ([], []))
        at.append(i)
        rows.append(c)
    return {k: (np.array(at), np.array(rows, dtype=np.int64)) for k, (at, rows) in out.items()}


def scan(tx: DataFrame, wanted: dict[str, list[Itemset]], once=None) -> dict[str, np.ndarray]:
    """Counts of ``wanted[ds]`` in each dataset of ``tx(ds, items, w)``; one pass for all of them. ``once``: what makes a pass."""
    out = {ds: np.zeros(len(c), np.int64) for ds, c in wanted.items()}
    todo = [(ds, i, c[i : i + PASS]) for ds, c in wanted.items() for i in range(0, len(c), PASS)]
    while todo:
        now, size = [], 0
        while todo and (not now or size + len(todo[0][2]) <= PASS):
            now.append(todo.pop(0))
            size += len(now[-1][2])
        for place, at, cnt in (once or _scan_once)(tx, [(ds, c) for ds, _, c in now]):
            ds, start, _ = now[place]
            out[ds][start + at] = cnt
    return out


def _scan_once(tx: DataFrame, lists: list[tuple[str, list[Itemset]]]) -> list[tuple[int, int, int]]:
    spark = tx.sparkSession
    plan = spark.sparkContext.broadcast([(ds, _by_length(c), len(c)) for ds, c in lists])  # at most PASS candidates

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums = [np.zeros(n, np.int64) for _, _, n in plan.value]
        used = {ds: np.unique(np.concatenate([a.ravel() for d, by, _ in plan.value if d == ds for _, a in by.values()] or [np.empty(0, np.int64)])) for ds, _, _ in plan.value}
        for batch in batches:
            names = np.array(batch.column("ds").to_pylist(), dtype=object)
            lists_ = batch.column("items")
            flat, ends = lists_.flatten().to_numpy(zero_copy_only=False), lists_.offsets.to_numpy()
            w = batch.column("w").to_numpy(zero_copy_only=False)
            row_of = np.repeat(np.arange(len(names)), np.diff(ends))
            for ds, own in used.items():
                mine = np.flatnonzero(names == ds)
                if not len(mine) or not len(own):
                    continue
                step = max(64, MATRIX // len(own) // 64 * 64)
                place = np.full(len(names), -1)
                place[mine] = np.arange(len(mine))
                at = np.searchsorted(own, flat)
                at[at == len(own)] = 0
                hit = (own[at] == flat) & (place[row_of] >= 0)
                r, c = place[row_of[hit]], at[hit]
                for s in range(0, len(mine), step):
                    n = min(step, len(mine) - s)
                    part = (r >= s) & (r < s + n)
                    bits = bit_rows(r[part] - s, c[part], n, len(own))
                    weights = w[mine[s : s + n]]
                    weights = None if (weights == 1).all() else weights
                    for k, (d, by, _) in enumerate(plan.value):
                        if d == ds:
                            for at_, cand in by.values():
                                sums[k][at_] += count_bits(bits, np.searchsorted(own, cand), weights)
        yield from _told(sums)

    parts = tx.select("ds", "items", "w").mapInArrow(kernel, "k int, c long, n long")
    total = parts.groupBy("k", "c").agg(F.sum("n").alias("n")).toPandas()  # a row for each candidate
    return list(zip(total["k"], total["c"], total["n"], strict=True))


def pack(tx: DataFrame, width: int) -> DataFrame:
    """``ds, n, w, bits``: ``n`` transactions a row as ``bit_rows`` over ``width`` items, made once for many passes; ``w``: their weights (null: all 1)."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            names = np.array(batch.column("ds").to_pylist(), dtype=object)
            lists = batch.column("items")
            flat, ends = lists.flatten().to_numpy(zero_copy_only=False), lists.offsets.to_numpy()
            w = batch.column("w").to_numpy(zero_copy_only=False)
            row_of = np.repeat(np.arange(len(names)), np.diff(ends))
            for ds in sorted(set(names)):
                mine = np.flatnonzero(names == ds)
                place = np.full(len(names), -1)
                place[mine] = np.arange(len(mine))
                hit = place[row_of] >= 0
                bits = bits_of(flat[hit], place[row_of[hit]], len(mine), width)
                weights = None if (w[mine] == 1).all() else w[mine].astype("<i8").tobytes()
                yield pa.RecordBatch.from_arrays([pa.array([ds]), pa.array([len(mine)], pa.int32()), pa.array([weights], pa.binary()), pa.array([np.ascontiguousarray(bits).tobytes()], pa.binary())], names=["ds", "n", "w", "bits"])

    return tx.select("ds", "items", "w").mapInArrow(kernel, "ds string, n int, w binary, bits binary")


def packed_once(parts: int, width: int):
    """As ``_scan_once`` for rows of ``pack``, which stand in ``parts`` partitions."""

    def once(packed: DataFrame, lists: list[tuple[str, list[Itemset]]]) -> list[tuple[int, int, int]]:
        plan = packed.sparkSession.sparkContext.broadcast([(ds, _by_length(c), len(c)) for ds, c in lists])  # at most PASS candidates

        def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            sums = [np.zeros(n, np.int64) for _, _, n in plan.value]
            for batch in batches:
                for ds, w, bits in zip(*[batch.column(c).to_pylist() for c in ("ds", "w", "bits")], strict=True):
                    rows, weights = np.frombuffer(bits, "<u8").reshape(width, -1), None if w is None else np.frombuffer(w, "<i8")
                    for k, (d, by, _) in enumerate(plan.value):
                        if d == ds:
                            for at, cand in by.values():
                                sums[k][at] += count_bits(rows, cand, weights)
            yield from _told(sums)

        got = packed.mapInArrow(kernel, "k int, c long, n long")
        if sum(len(c) for _, c in lists) * parts > DIRECT:
            got = got.groupBy("k", "c").agg(F.sum("n").alias("n"))
        total = got.toPandas().groupby(["k", "c"], as_index=False)["n"].sum()  # a row for each candidate, or for each and part within DIRECT
        return list(zip(total["k"], total["c"], total["n"], strict=True))

    return once


def _told(sums: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
    """The counts above 0 of a task: list ``k``, place ``c`` in it, ``n``."""
    for k, s in enumerate(sums):
        some = np.flatnonzero(s)
        for i in range(0, len(some), 65536):
            got = some[i : i + 65536]
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(got), k, np.int32)), pa.array(got.astype(np.int64)), pa.array(s[got])], names=["k", "c", "n"])


def pair_counts(tx: DataFrame, allowed: dict[str, np.ndarray | None], items: int) -> DataFrame:
    """``_a, _b`` and a column of counts for each dataset of ``allowed``: every pair of codes that occurs, in one pass.

    ``allowed``: the codes that count in each dataset, sorted (None: all); ``items``: codes are below it. Counts are summed in the task first.
    """
    names = list(allowed)
    plan = tx.sparkSession.sparkContext.broadcast([(ds, own) for ds, own in allowed.items()])

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, tuple[list, list]] = {ds: ([], []) for ds in names}
        size = dict.fromkeys(names, 0)

        def squeeze(ds: str) -> None:
            pairs, n = held[ds]
            every, back = np.unique(np.concatenate(pairs), return_inverse=True)
            held[ds] = ([every], [np.bincount(back, np.concatenate(n), len(every)).astype(np.int64)])
            size[ds] = len(every)

        def told(ds: str) -> Iterator[pa.RecordBatch]:
            (pairs,), (n,) = held[ds]
            for i in range(0, len(pairs), 65536):
                p = pairs[i : i + 65536]
                yield pa.RecordBatch.from_arrays([pa.array([ds] * len(p)), pa.array(p), pa.array(n[i : i + 65536])], names=["ds", "p", "n"])
            held[ds], size[ds] = ([], []), 0

        for batch in batches:
            ds_of = np.array(batch.column("ds").to_pylist(), dtype=object)
            lists = batch.column("items")
            flat, ends = lists.flatten().to_numpy(zero_copy_only=False).astype(np.int64), lists.offsets.to_numpy()
            w = batch.column("w").to_numpy(zero_copy_only=False)
            row = np.repeat(np.arange(len(ds_of)), np.diff(ends))
            for ds, own in plan.value:
                use = (ds_of == ds)[row]
                if own is not None and len(own):
                    at = np.searchsorted(own, flat)
                    at[at == len(own)] = 0
                    use &= own[at] == flat
                x, r = flat[use], row[use]
                gap = 1
                while gap < len(r):  # items are sorted in a row: partners stand ``gap`` places apart
                    same = np.flatnonzero(r[gap:] == r[:-gap])
                    if not len(same):
                        break
                    held[ds][0].append(x[same] * items + x[same + gap])
                    held[ds][1].append(w[r[same]])
                    size[ds] += len(same)
                    gap += 1
                    if size[ds] > HELD:
                        squeeze(ds)
                        if size[ds] > HELD // 2:
                            yield from told(ds)
        for ds in names:
            if size[ds]:
                squeeze(ds)
                yield from told(ds)

    parts = tx.where(F.col("ds").isin(names)).select("ds", "items", "w").mapInArrow(kernel, "ds string, p long, n long")
    sums = parts.groupBy("p").agg(*[F.coalesce(F.sum(F.when(F.col("ds") == d, F.col("n"))), F.lit(0)).alias(d) for d in names])
    return sums.select(F.floor(F.col("p") / items).cast("int").alias("_a"), (F.col("p") % items).cast("int").alias("_b"), *names)


def candidate_frame(tx: DataFrame, wanted: dict[str, list[Itemset]]) -> DataFrame:
    """``ds, c, itemset`` of the candidates."""
    rows = [(ds, i, list(c)) for ds, cs in wanted.items() for i, c in enumerate(cs)]
    pdf = pd.DataFrame(rows, columns=["ds", "c", "itemset"])
    return tx.sparkSession.createDataFrame(pdf, "ds string, c long, itemset array<int>")


def _totals(counted: DataFrame, wanted: dict[str, list[Itemset]]) -> dict[str, np.ndarray]:
    out = {ds: np.zeros(len(c), np.int64) for ds, c in wanted.items()}
    for r in counted.toPandas().itertuples(index=False):  # a row for each candidate
        out[r.ds][r.c] = r.n
    return out


def prefix_join(tx: DataFrame, wanted: dict[str, list[Itemset]]) -> dict[str, np.ndarray]:
    """As ``scan``, with joins on the first item only."""
    c = candidate_frame(tx, wanted).withColumn("first", F.col("itemset")[0])
    rows = tx.select("ds", "items", "w", F.explode("items").alias("first"))
    rest = F.slice("itemset", 2, 1_000_000)
    hit = rows.join(c, ["ds", "first"]).where(F.forall(rest, lambda x: F.array_contains("items", x)))
    return _totals(hit.groupBy("ds", "c").agg(F.sum("w").alias("n")), wanted)


def to_blocks(tx: DataFrame) -> DataFrame:
    """``ds, item, block, bits``: 64 transactions (each with its weight's copies as planes) a block."""
    planes = F.transform(F.filter(F.sequence(F.lit(0), F.lit(40)), lambda b: F.call_function("shiftright", F.col("w"), b).bitwiseAND(F.lit(1)) == 1), lambda b: b)
    rows = tx.select("ds", "items", F.explode(planes).alias("plane")).withColumn("_at", F.monotonically_increasing_id())
    block, pos = F.floor(F.col("_at") / 64), (F.col("_at") % 64).cast("int")
    one = F.expr("shiftleft(1L, pos)")
    return rows.select("ds", "plane", block.alias("block"), pos.alias("pos"), F.explode("items").alias("item")).groupBy("ds", "item", "plane", "block").agg(F.bit_or(one).alias("bits"))


def blocks(tx: DataFrame, wanted: dict[str, list[Itemset]]) -> dict[str, np.ndarray]:
    """As ``scan``, in expressions only: vertical blocks joined to the candidates' items."""
    c = candidate_frame(tx, wanted)
    parts = c.select("ds", "c", F.size("itemset").alias("k"), F.explode("itemset").alias("item"))
    both = to_blocks(tx).join(parts, ["ds", "item"]).groupBy("ds", "c", "k", "plane", "block").agg(F.expr("bit_and(bits)").alias("bits"), F.count("*").alias("have"))
    hits = both.where("have = k").groupBy("ds", "c").agg(F.expr("sum(bit_count(bits) * shiftleft(1L, plane))").alias("n"))
    return _totals(hits, wanted)


KERNELS = {"scan": scan, "blocks": blocks, "prefix_join": prefix_join}


def pick_kernel(transactions: int, items: int) -> str:
    """``auto``: joins for tables so small that starting Python workers would cost more, else ``scan``."""
    return "prefix_join" if transactions * max(1, items) < 2_000 else "scan"
