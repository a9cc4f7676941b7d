"""Best-fit packing into sequences of several permitted lengths.

The plan needs only the number of pieces of each length, a histogram no longer than the largest permitted length. On it, best fit in
falling order of length is run for all equal pieces at once: bins with the same free room form runs, pieces of one length fill a run of bins
together, and a piece that fits nowhere opens a bin. Which permitted length it opens is settled for all lengths jointly: a policy names the length
that pieces of each class (by the smallest length that holds them) open, each policy's whole plan is worked out on the histogram, and the one of
least total cost is taken. At the end every bin shrinks to the least permitted length that holds its contents; the cost counts that. Rows are then matched to the plan by their rank within their length; ranks
come from sums over slices of each length's rows, so a length that holds a third of all rows is ranked in many tasks.

Defined results. A text longer than the largest sequence is cut into full sequences and a rest, nothing is dropped. Null and empty texts
have no tokens: one piece of length 0 in no sequence (``seq_id`` null). Equal lengths are ranked by id, text hash and piece; repeated
rows are pieces of their own. Other columns are ignored. Empty tables give empty results.
"""

from __future__ import annotations

from bisect import bisect_left
from collections.abc import Callable, Iterator
from itertools import product

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from crossfreq.llm.common import cut, text_of
from crossfreq.llm.mixing import word_count

LENGTHS = (512, 1024, 2048)
#: Rows of one length in one slice, on average.
RANKED = 1000
#: Plan entries up to which the plan is broadcast.
MAX_ENTRIES = 500_000
#: Lengths up to which every policy is tried; with more, one class after the other is improved.
EVERY_POLICY = 5


def sequence_cost(length: int) -> float:
    """Cost of one sequence: a fixed part (its launch and ends), its tokens, and their attention."""
    return 96 + length + length * length / 16384


def policies(lengths: tuple[int, ...]) -> Iterator[tuple[int, ...]]:
    """Every choice of a length to open for each class of pieces; the smallest that fits comes first."""
    yield from product(*[lengths[i:] for i in range(len(lengths))])


def best_plan(counts: dict[int, int], lengths: tuple[int, ...] = LENGTHS, cost: Callable[[int], float] = sequence_cost) -> tuple[list[tuple], int, tuple[int, ...], float]:
    """Plan, number of bins, policy and total cost of the policy that costs least; ties go to smaller lengths."""
    lengths = tuple(sorted(lengths))

    def tried(policy: tuple[int, ...]) -> tuple:
        plan, bins, total = plan_bins(counts, lengths, policy, cost)
        return total, policy, plan, bins

    if len(lengths) <= EVERY_POLICY:
        total, policy, plan, bins = min((tried(p) for p in policies(lengths)), key=lambda x: x[:2])
        return plan, bins, policy, total
    best, better = tried(lengths), True
    while better:
        better = False
        for i in range(len(lengths)):
            for c in lengths[i:]:
                new = tried((*best[1][:i], c, *best[1][i + 1 :]))
                if new[:2] < best[:2]:
                    best, better = new, True
    return best[2], best[3], best[1], best[0]


def plan_bins(counts: dict[int, int], lengths: tuple[int, ...] = LENGTHS, policy: tuple[int, ...] | None = None, cost: Callable[[int], float] = sequence_cost) -> tuple[list[tuple], int, float]:
    """Plan entries ``(length, first rank, pieces, first bin, pieces a bin, offset, final length)``, the number of bins and their cost.

    ``policy``: the length to open for pieces whose smallest fitting length is the first, second... (by default that length itself).
    Piece ``r`` of the entry goes to bin ``first bin + (r - first rank) // per bin`` at ``offset + ((r - first rank) % per bin) * length``.
    """
    lengths = tuple(sorted(lengths))
    policy = policy or lengths
    room: dict[int, list[tuple[int, int, int]]] = {}  # free room -> runs (first bin, bins, size)
    placed, bins = [], 0
    free: list[int] = []  # sorted keys of room

    def put(r: int, run: tuple[int, int, int]) -> None:
        if r not in room:
            free.insert(bisect_left(free, r), r)
            room[r] = []
        room[r].append(run)

    for size in sorted((k for k in counts if k > 0 and counts[k]), reverse=True):
        todo, rank = counts[size], 0
        while todo:
            at = bisect_left(free, size)
            if at < len(free):
                r = free[at]
                start, many, cap = room[r].pop()
                if not room[r]:
                    del room[r], free[at]
            else:
                cap = policy[bisect_left(lengths, size)]
                r, start, many = cap, bins, -(-todo // (cap // size))
                bins += many
            each = r // size
            full = min(many, todo // each)
            if full:
                placed.append((size, rank, full * each, start, each, cap - r, cap))
                put(r - each * size, (start, full, cap))
                todo, rank = todo - full * each, rank + full * each
            if todo and full < many:
                placed.append((size, rank, todo, start + full, todo, cap - r, cap))
                put(r - todo * size, (start + full, 1, cap))
                todo, full = 0, full + 1
            if full < many:
                put(r, (start + full, many - full, cap))
    runs = sorted((start, start + many, min(c for c in lengths if c >= cap - r)) for r, group in room.items() for start, many, cap in group)
    starts, out = [a for a, _, _ in runs], []
    for size, rank, n, start, each, offset, _ in placed:  # cut the entries where the final length changes
        end, b = start + -(-n // each), start
        i = bisect_left(starts, b + 1) - 1
        while b < end:
            stop = min(end, runs[i][1])
            out.append((size, rank + (b - start) * each, min(n, (stop - start) * each) - (b - start) * each, b, each, offset, runs[i][2]))
            b, i = stop, i + 1
    merged: list[tuple] = []
    for e in out:
        p = merged[-1] if merged else None
        if p and p[0] == e[0] and p[4] == e[4] and p[5:] == e[5:] and p[1] + p[2] == e[1] and p[2] % p[4] == 0 and p[3] + p[2] // p[4] == e[3]:
            merged[-1] = (*p[:2], p[2] + e[2], *p[3:])
        else:
            merged.append(e)
    return merged, bins, sum((b - a) * cost(c) for a, b, c in runs)


def pack(docs: DataFrame, lengths: tuple[int, ...] = LENGTHS, cost: Callable[[int], float] = sequence_cost, id_col: str = "doc_id", text_col: str = "text", tokens: Column | None = None) -> DataFrame:
    """``doc_id, piece, start, n_tokens, seq_id, seq_length, seq_offset``, one row per piece."""
    most = max(lengths)
    rows = docs.select(F.col(id_col).alias("doc_id"), F.xxhash64(text_of(text_col)).alias("_x"), (word_count(text_of(text_col)) if tokens is None else tokens).alias("_n"))
    rows = rows.withColumn("piece", F.explode(F.sequence(F.lit(0).cast("long"), F.greatest(F.ceil(F.col("_n") / most) - 1, F.lit(0).cast("long")))))
    start = F.col("piece") * most
    rows = cut(rows.select("doc_id", "_x", "piece", start.alias("start"), F.least(F.col("_n") - start, F.lit(most)).alias("n_tokens")))
    counts = {int(r[0]): int(r[1]) for r in rows.groupBy("n_tokens").count().collect()}  # at most one row for each length
    entries = best_plan(counts, lengths, cost)[0]
    spark = docs.sparkSession
    slices = spark.createDataFrame([(k, -(-n // RANKED)) for k, n in counts.items()], "n_tokens long, _slices long")
    rows = rows.join(F.broadcast(slices), "n_tokens")  # at most one row for each length
    rows = rows.withColumn("_slice", F.pmod(F.xxhash64("doc_id", "_x", "piece"), F.col("_slices")).cast("int")).drop("_slices")
    before = rows.groupBy("n_tokens", "_slice").count()
    before = before.withColumn("_base", F.sum("count").over(Window.partitionBy("n_tokens").orderBy("_slice")) - F.col("count")).drop("count")
    inside = Window.partitionBy("n_tokens", "_slice").orderBy("doc_id", "_x", "piece")
    ranked = rows.withColumn("_row", F.row_number().over(inside) - 1).join(before, ["n_tokens", "_slice"]).withColumn("_rank", F.col("_base") + F.col("_row"))
    plan = spark.createDataFrame(entries, "_len long, _first long, _many long, _bin long, _each long, _offset long, seq_length long")
    hit = (F.col("n_tokens") == F.col("_len")) & (F.col("_rank") >= F.col("_first")) & (F.col("_rank") < F.col("_first") + F.col("_many"))
    nth = F.col("_rank") - F.col("_first")
    out = ranked.join(F.broadcast(plan) if len(entries) <= MAX_ENTRIES else plan, hit, "left")
    return out.select("doc_id", "piece", "start", "n_tokens", (F.col("_bin") + F.floor(nth / F.col("_each"))).alias("seq_id"), "seq_length", (F.col("_offset") + nth % F.col("_each") * F.col("n_tokens")).alias("seq_offset"))
