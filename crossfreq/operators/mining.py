"""Mining calls over encoded transactions: solo, bounded, joint and support counts.

The data never comes to the driver. The driver holds candidates and frequent itemsets, which grow with what is asked for and not with
the data, within ``MAX_SETS``; beyond that the calls of ``operators.frames`` do the same with tables only.
"""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass, field
from fractions import Fraction
from functools import partial
from itertools import combinations

import numpy as np
import pandas as pd
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from crossfreq.functions.itemsets import SEPARATOR, escape
from crossfreq.functions.levels import reaches, reaches_col
from crossfreq.operators.kernels import KERNELS, PACKED, Itemset, bits_of, count_bits, pack, packed_once, pair_counts, pick_kernel, scan

MAX_SETS = 2_000_000
#: Spaces up to this size are counted in one pass, whatever their lengths.
ONE_PASS = 100_000
#: More candidate pairs than this aren't listed: the pairs that occur are counted instead.
LISTED_PAIRS = 50_000
#: Transactions that one local mine of ``mine_twopass`` works on.
LOCAL_ROWS = 1 << 17


class TooManyItemsets(RuntimeError):
    """More itemsets than the driver may hold."""


@dataclass
class Prepared:
    """Encoded transactions of several datasets.

    ``tx``: ``ds, items array<int>, w``, items trimmed to the vocabulary; ``sizes``: all transactions of each dataset, also those
    trimmed to nothing; ``vocab``: labels by code; ``single``: counts of the vocabulary's items; ``labels``: a table ``code, item`` in
    place of both where the vocabulary is too large for the driver; ``log``: candidates and frequent sets of each call and length;
    ``memo``: counts by dataset of what was counted before (None: keep none), for measures that run many plans over the same rows.
    """

    tx: DataFrame
    sizes: dict[str, int]
    vocab: list[str]
    single: dict[str, dict[int, int]]
    kernel: str = "auto"
    passes: int = 0
    labels: DataFrame | None = None
    log: list[tuple] = field(default_factory=list)
    memo: dict[str, dict[Itemset, int]] | None = None
    #: Partitions of ``tx`` if its rows may be kept as bit rows too (0: not), and these once they are made.
    parts: int = 0
    bits: DataFrame | None = None

    #: Whether the items of a transaction have an order that counts.
    ordered = False

    @property
    def datasets(self) -> list[str]:
        return list(self.sizes)

    # What the miner asks of a kind of pattern; ``operators.sequences`` has another one.

    def extend(self, frequent: set[Itemset], space: set[Itemset] | None = None) -> list[Itemset]:
        return next_candidates(frequent, space)

    def closure(self, sets) -> set[Itemset]:
        return down_closure(sets)

    def text(self, s: Itemset) -> str:
        return SEPARATOR.join(sorted(escape(self.vocab[i]) for i in s))

    def scanner(self):
        return KERNELS[self.kernel if self.kernel != "auto" else pick_kernel(sum(self.sizes.values()), len(self.vocab))]

    def source(self):
        """What a pass reads, and its kernel: bit rows where the vocabulary is small, else the encoded rows."""
        kernel = self.scanner()
        if not self.parts or kernel is not scan or len(self.vocab) > PACKED:
            return self.tx, kernel
        if self.bits is None:
            self.bits = pack(self.tx, len(self.vocab)).persist(StorageLevel.MEMORY_AND_DISK)
        return self.bits, partial(scan, once=packed_once(self.parts, len(self.vocab)))

    def pairs(self, asks: list[dict[str, Fraction]]) -> list[dict[Itemset, dict[str, int]]] | None:
        """The pairs that meet each of several demands on single-frequent items, by one pass without candidates."""
        live = [a for a in asks if all(self.sizes.get(d) for d in a)]
        if not live:
            return [{} for _ in asks]
        least = {d: min(a[d] for a in live if d in a) for a in live for d in a}
        allowed = {d: np.array(sorted(i for i, n in self.single.get(d, {}).items() if reaches(n, self.sizes[d], a)), np.int64) for d, a in least.items()}
        if not any(len(x) for x in allowed.values()):
            return [{} for _ in asks]
        allowed = {d: x if len(x) else np.array([-1]) for d, x in allowed.items()}
        self.passes += 1
        sums, keep = pair_counts(self.tx, allowed, max(1, len(self.vocab))), None
        for a in live:
            one = None
            for d, x in a.items():
                c = reaches_col(F.col(d), self.sizes[d], x)
                one = c if one is None else one & c
            keep = one if keep is None else keep | one
        got = sums.where(keep).limit(MAX_SETS + 1).toPandas()
        if len(got) > MAX_SETS:
            raise TooManyItemsets(f"more than {MAX_SETS} frequent pairs")
        rows = list(zip(got["_a"].tolist(), got["_b"].tolist(), *[got[d].tolist() for d in allowed], strict=True))
        out = []
        for ask in asks:
            at = [(d, list(allowed).index(d) + 2, a) for d, a in ask.items()] if ask in live else None
            out.append({} if at is None else {(r[0], r[1]): {d: r[j] for d, j, _ in at} for r in rows if all(reaches(r[j], self.sizes[d], a) for d, j, a in at)})
        return out

    def count(self, wanted: dict[str, list[Itemset]]) -> dict[str, list[int]]:
        """Counts of itemsets; single items are known already, the others take one pass (``passes`` has it too if ``memo`` saves reading)."""
        out = {ds: [self.single.get(ds, {}).get(c[0], 0) if len(c) == 1 else 0 for c in cs] for ds, cs in wanted.items()}
        longer = {ds: [(i, c) for i, c in enumerate(cs) if len(c) > 1] for ds, cs in wanted.items()}
        longer = {ds: x for ds, x in longer.items() if x and self.sizes.get(ds)}
        if not longer:
            return out
        self.passes += 1
        seen = {ds: (self.memo or {}).get(ds, {}) for ds in longer}
        fresh = {ds: [c for _, c in x if c not in seen[ds]] for ds, x in longer.items()}
        fresh = {ds: c for ds, c in fresh.items() if c}
        if fresh:
            rows, counted = self.source()
            rows = rows.where(F.col("ds").isin(list(fresh))) if len(fresh) < len(self.sizes) else rows
            got = counted(rows, fresh)
            for ds, c in fresh.items():
                seen[ds] = seen[ds] | dict(zip(c, map(int, got[ds]), strict=True))
                if self.memo is not None and sum(map(len, self.memo.values())) < MAX_SETS:
                    self.memo[ds] = seen[ds]
        for ds, x in longer.items():
            for i, c in x:
                out[ds][i] = seen[ds][c]
        return out


@dataclass
class Task:
    """One call: datasets and levels, and the space (None: everything). ``found``: itemset to counts by dataset."""

    demands: dict[str, Fraction]
    space: set[Itemset] | None = None
    found: dict[Itemset, dict[str, int]] = field(default_factory=dict)


def next_candidates(frequent: set[Itemset], space: set[Itemset] | None = None) -> list[Itemset]:
    """Itemsets one item longer all of whose parts are frequent, joined on a common beginning."""
    heads: dict[Itemset, list[int]] = {}
    for s in frequent:
        heads.setdefault(s[:-1], []).append(s[-1])
    out = []
    for head, last in heads.items():
        for a, b in combinations(sorted(last), 2):
            c = (*head, a, b)
            if (space is None or c in space) and all(c[:i] + c[i + 1 :] in frequent for i in range(len(c) - 2)):
                out.append(c)
                if len(out) > MAX_SETS:
                    raise TooManyItemsets(f"more than {MAX_SETS} candidates of {len(c)} items; raise the level, set max_len or use the table calls")
    return out


def mine_many(data: Prepared, tasks: list[Task], max_len: int | None = None, mode: str = "auto") -> None:
    """Run calls together: they share each pass over the data. Fills ``found``.

    ``mode``: bounded calls count their whole space at once (``onepass``), length by length (``levelwise``), or by its size (``auto``).
    """
    frontier: dict[int, set[Itemset]] = {}
    at_once = [t for t in tasks if t.space is not None and (all(a == 0 for a in t.demands.values()) or mode == "onepass" or mode == "auto" and len(t.space) <= ONE_PASS)]
    by_level = [t for t in tasks if not any(t is o for o in at_once)]
    k = 1
    while True:
        asked: list[tuple[Task, list[Itemset]]] = []
        if k == 1:
            asked += [(t, sorted(s for s in t.space if max_len is None or len(s) <= max_len)) for t in at_once]
        swept = _sweep_pairs(data, by_level, frontier) if k == 2 and (max_len is None or max_len >= 2) else {}
        for i, t in enumerate(by_level):
            if i in swept:
                continue
            if k == 1:
                c = sorted((x,) for x in range(len(data.vocab)) if t.space is None or (x,) in t.space)
            else:
                c = data.extend(frontier.get(i, set()), t.space) if frontier.get(i) and (max_len is None or k <= max_len) else []
            asked.append((t, c))
        if not swept and not any(c for _, c in asked):
            return
        wanted: dict[str, dict[Itemset, int]] = {}
        for t, c in asked:
            for ds in t.demands:
                own = wanted.setdefault(ds, {})
                for s in c:
                    own.setdefault(s, len(own))
        got = data.count({ds: list(own) for ds, own in wanted.items()})
        for t, c in asked:
            passed = set()
            for s in c:
                counts = {ds: got[ds][wanted[ds][s]] for ds in t.demands}
                if all(reaches(counts[ds], data.sizes[ds], a) and (a == 0 or data.sizes[ds]) for ds, a in t.demands.items()):
                    t.found[s] = counts
                    passed.add(s)
            for i, o in enumerate(by_level):
                if o is t:
                    frontier[i] = passed
            _note(data, t, Counter(map(len, c)), Counter(map(len, passed)))
        for i, found in swept.items():
            t, m = by_level[i], len(frontier[i])
            t.found |= found
            frontier[i] = set(found)
            _note(data, t, {2: m * (m - 1) // 2}, {2: len(found)})
        if sum(len(t.found) for t in tasks) > MAX_SETS:
            raise TooManyItemsets(f"more than {MAX_SETS} frequent itemsets; raise the levels, set max_len or use the table calls")
        k += 1


def _note(data: Prepared, t: Task, candidates: dict[int, int], frequent: dict[int, int]) -> None:
    data.log += [(t, n, candidates[n], frequent.get(n, 0)) for n in candidates if candidates[n]]


def _sweep_pairs(data: Prepared, tasks: list[Task], frontier: dict[int, set[Itemset]]) -> dict[int, dict[Itemset, dict[str, int]]]:
    """Frequent pairs of the unbounded calls, where one of them would have to list too many candidates."""
    free = [i for i, t in enumerate(tasks) if t.space is None and len(frontier.get(i, ())) > 1]
    if data.kernel != "auto" or not any(len(frontier[i]) * (len(frontier[i]) - 1) // 2 > LISTED_PAIRS for i in free):
        return {}
    found = data.pairs([tasks[i].demands for i in free])
    return {} if found is None else dict(zip(free, found, strict=True))


def mine_solo(data: Prepared, ds: str, alpha: Fraction, max_len: int | None = None) -> dict[Itemset, int]:
    """Frequent itemsets of one dataset and their counts."""
    return {s: c[ds] for s, c in mine_joint(data, {ds: alpha}, max_len).items()}


def mine_joint(data: Prepared, demands: dict[str, Fraction], max_len: int | None = None) -> dict[Itemset, dict[str, int]]:
    """Itemsets that are frequent in each listed dataset; a candidate dies when it fails in any of them."""
    task = Task(dict(demands))
    mine_many(data, [task], max_len)
    return task.found


def mine_bounded(data: Prepared, ds: str, alpha: Fraction, space: set[Itemset], mode: str = "auto", max_len: int | None = None) -> dict[Itemset, int]:
    """Frequent itemsets of one dataset inside a down-closed space."""
    task = Task({ds: alpha}, set(space))
    mine_many(data, [task], max_len, mode)
    return {s: c[ds] for s, c in task.found.items()}


def count_support(data: Prepared, ds: str, space: set[Itemset]) -> dict[Itemset, int]:
    """Counts of all itemsets of a space, zeros too."""
    return mine_bounded(data, ds, Fraction(0), space)


def down_closure(sets) -> set[Itemset]:
    """All non-empty subsets of the given itemsets."""
    return {c for s in sets for k in range(1, len(s) + 1) for c in combinations(s, k)}


def is_down_closed(sets: set[Itemset]) -> bool:
    return all(s[:i] + s[i + 1 :] in sets for s in sets if len(s) > 1 for i in range(len(s)))


def mine_fpgrowth(data: Prepared, ds: str, alpha: Fraction, max_len: int | None = None) -> dict[Itemset, int]:
    """Solo mine by parallel FP-growth of Spark's machine learning library, for cross-checks and very deep patterns.

    It knows nothing of weights, so compacted transactions are repeated; its level is rounded, so the exact one is applied after it.
    """
    from pyspark.ml.fpm import FPGrowth

    n = data.sizes[ds]
    rows = data.tx.where(F.col("ds") == ds).select("items", F.explode(F.sequence(F.lit(1), F.col("w").cast("int"))).alias("_copy")).select("items")
    have = rows.count()  # without those trimmed to nothing
    if not have:
        return {}
    model = FPGrowth(itemsCol="items", minSupport=min(1.0, max(0.0, float(alpha) * n / have - 1e-9))).fit(rows)
    sets = model.freqItemsets if max_len is None else model.freqItemsets.where(F.size("items") <= max_len)
    found = sets.where(reaches_col(F.col("freq"), n, alpha)).limit(MAX_SETS + 1).toPandas()
    if len(found) > MAX_SETS:
        raise TooManyItemsets(f"more than {MAX_SETS} frequent itemsets")
    return {tuple(sorted(s)): int(c) for s, c in zip(found["items"], found["freq"], strict=True)}


def mine_twopass(data: Prepared, ds: str, alpha: Fraction, max_len: int | None = None) -> dict[Itemset, int]:
    """Solo mine in two passes over the data: slices of each partition mine their own rows at the same share, then the union is counted.

    A set that is frequent overall is frequent in at least one slice, so none is missed; what the trim took away only raises
    the local shares. A slice has ``LOCAL_ROWS`` transactions at most and holds them as bit rows only.
    """
    num, den, most = alpha.numerator, alpha.denominator, max_len
    rows = data.tx.where(F.col("ds") == ds)
    have = rows.agg(F.sum("w")).first()[0] or 0
    # rows without kept items aren't in tx: a share of all rows is no smaller a share of those at hand
    floor_share = max(1.0, data.sizes[ds] / have) if have else 1.0

    def mined(flat: np.ndarray, row: np.ndarray, weights: np.ndarray):
        floor = floor_share * num * int(weights.sum()) * (1 - 1e-12)
        singles = np.bincount(flat, weights[row]).astype(np.int64)
        kept = np.flatnonzero(singles * den >= floor)
        kept = kept[singles[kept] > 0]
        use = np.isin(flat, kept)
        bits = bits_of(np.searchsorted(kept, flat[use]), row[use], len(weights), len(kept))
        level = {(i,) for i in range(len(kept))}
        k = 1
        while level:
            for at in range(0, len(level), 65536):
                yield pd.DataFrame({"itemset": [[int(kept[i]) for i in s] for s in sorted(level)[at : at + 65536]]})
            k += 1
            nxt = next_candidates(level) if most is None or k <= most else []
            if not nxt:
                return
            got = count_bits(bits, np.array(nxt), weights)
            level = {s for s, n in zip(nxt, got.tolist(), strict=True) if n * den >= floor}

    def local(it):
        lists, weights, size = [], [], 0
        for pdf in it:
            for at in range(0, len(pdf), LOCAL_ROWS):
                part = pdf.iloc[at : at + LOCAL_ROWS]
                if size + len(part) > LOCAL_ROWS:
                    yield from slice_of(lists, weights)
                    lists, weights, size = [], [], 0
                lists.append(part["items"])
                weights.append(part["w"].to_numpy(np.int64))
                size += len(part)
        if size:
            yield from slice_of(lists, weights)

    def slice_of(lists, weights):
        flat = np.concatenate([np.asarray(x, np.int64) for s in lists for x in s])
        row = np.repeat(np.arange(sum(map(len, lists))), [len(x) for s in lists for x in s])
        yield from mined(flat, row, np.concatenate(weights))

    union = rows.select("items", "w").mapInPandas(local, "itemset array<int>").distinct()
    found = union.limit(MAX_SETS + 1).toPandas()["itemset"]
    if len(found) > MAX_SETS:
        raise TooManyItemsets(f"more than {MAX_SETS} locally frequent itemsets")
    candidates = [tuple(int(i) for i in s) for s in found]
    counts = data.count({ds: candidates})[ds] if candidates else []
    return {s: n for s, n in zip(candidates, counts, strict=True) if reaches(n, data.sizes[ds], alpha)}
