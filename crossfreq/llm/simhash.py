"""Near-duplicate detection on 64-bit similarity fingerprints with pivot distance tables.

1. Fingerprint: each bit is set if it is set in more than half the XXH64 hashes of the document's word shingles.
2. Pivot table: equal fingerprints are folded; for each the Hamming distances to many fixed reference fingerprints are worked out once and stored.
   By the triangle inequality a pair whose largest coordinate difference exceeds ``t`` cannot link.
3. Candidates: the 64 bits are cut into blocks; two fingerprints that differ in at most ``t`` bits agree wholly in at least ``blocks - t`` of them,
   so a row per choice of that many blocks meets every true partner (exact, no missed link). A bucket with more than ``HOT`` fingerprints (one
   template, many variants) is split: its members are dealt anew by more blocks and by bands of their first pivot's distance, each to its own band
   and the next one, so partners in neighbouring bands still meet.
4. Inside a bucket pairs are discarded by the pivot table and the survivors verified by exact distance. A breadth-first walk, from the fingerprint
   nearest to the bucket's majority, visits unlinked members only and gives out a spanning forest, never all pairs.
5. Components of the links; each document gets the smallest id it can reach.

``drop_near_copies``, a pipeline stage without a contract, has a rule of its own: sets of five-word shingles with Jaccard 0.8 or more link.
Such sets differ in about 0.15 of their fingerprint's bits, too many for choices of blocks, so the steps above are taken with several fingerprints:

1. Each set has a row of independent 64-bit fingerprints (``wide_print``), as many as leave a pair at 0.8 unmet with chance ``NEAR_MISS`` or less.
2. Each fingerprint's distances to the references are worked out once and go with it.
3. Two sets meet where some fingerprint agrees in a whole block, long enough for the number of sets. A task deals one fingerprint of all sets; of
   more than ``GROUP`` sets, those of one block whose first bits are equal.
4. Inside a bucket pairs are discarded by pivot distances, survivors verified by exact distance in this fingerprint (``NEAR_RADIUS``) and over the
   first ``CHECKED`` ones (``NEAR_WIDE``). Only a spanning forest is given out; buckets beyond ``HOT`` are walked.
5. Components of the links are families; inside a family a walk links by exact Jaccard (of 64-bit shingle hashes).

``NEAR_RATE`` is the largest share of differing bits that any pair at 0.8 expects, that of four shingles against five; next come 0.161 and less. A
pair that expects 0.161 is missed with chance below 0.000001.

Defined results. Null and white-space texts have fingerprint zero and link like any other. Null ids never become a component's
id unless a whole component has none. Repeated rows share their fingerprint. Other columns are ignored. Empty tables give empty results.
"""

from __future__ import annotations

from collections import deque
from collections.abc import Callable, Iterator
from itertools import combinations
from math import ceil, comb, log, log2

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from crossfreq.llm.common import boxed, cut, same_row, small, text_of, without
from crossfreq.llm.components import components

SHINGLE, SEED, RADIUS, PIVOTS = 4, 42, 4, 24
#: Fingerprints of a bucket from which it is split, and blocks that its members are then dealt by, beyond the radius.
HOT, FINE = 4096, 4
#: The stage: words of a shingle, least Jaccard as a fraction.
NEAR_WORDS, NEAR_NUM, NEAR_DEN = 5, 4, 5
#: Its fingerprints: bits that may differ in the one that meets and in the first CHECKED, share of bits that differ at worst, chance of a miss.
NEAR_RADIUS, NEAR_WIDE, CHECKED, NEAR_RATE, NEAR_MISS = 13, 75, 4, 3 / 16, 1e-4
#: References of the stage, sets that one task deals by all blocks, and mean size of a bucket from which blocks grow (``HOT`` beyond ``GROUP``).
NEAR_PIVOTS, GROUP, FULL = 8, 1 << 20, 512


def fingerprint_of(text: str | None, words: int = SHINGLE, seed: int = SEED) -> int:
    """The unsigned 64-bit fingerprint of one text."""
    parts = (text or "").encode("utf-8", "surrogatepass").lower().split()  # bytes: ASCII letters and ASCII white space only
    if not parts:
        return 0
    line = b" ".join(parts)
    if len(parts) < words:
        return xxhash.xxh64_intdigest(line, seed)
    gaps = np.flatnonzero(np.frombuffer(line, np.uint8) == 32)
    starts = np.concatenate(([0], gaps + 1))[: len(parts) - words + 1].tolist()
    ends = np.concatenate((gaps, [len(line)]))[words - 1 :].tolist()
    digest, bits, step = xxhash.xxh64_intdigest, np.zeros(64, np.int64), 1 << 16
    for i in range(0, len(starts), step):  # bounded memory for very long texts
        hashes = np.array([digest(line[a:b], seed) for a, b in zip(starts[i : i + step], ends[i : i + step], strict=True)], dtype="<u8")
        bits += np.unpackbits(hashes.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(bits * 2 > len(starts), bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``_id, _x, fp``: id, xxhash64 of the text and signed fingerprint, one row per row of ``docs``."""

    def batches(it: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in it:
            fp = np.array([fingerprint_of(t) for t in pdf["_t"]], dtype=np.uint64).view(np.int64)
            yield pd.DataFrame({"_id": pdf["_id"], "_x": pdf["_x"], "fp": fp})

    kind = dict(docs.select(F.col(id_col).alias("_id")).dtypes)["_id"]
    return docs.select(F.col(id_col).alias("_id"), F.xxhash64(text_of(text_col)).alias("_x"), text_of(text_col).alias("_t")).mapInPandas(batches, f"_id {kind}, _x long, fp long")


def pivot_set(count: int = PIVOTS, seed: int = 7) -> np.ndarray:
    """Fixed pseudo-random reference fingerprints."""
    return np.random.default_rng(seed).integers(0, 2**64, count, dtype=np.uint64)


def block_plan(n: int, radius: int = RADIUS) -> list[int]:
    """Masks, one per choice of blocks, selective enough for ``n`` different fingerprints."""
    blocks = radius + 2
    while blocks < radius + 5 and n > 2 ** (64 * (blocks - radius) / blocks):
        blocks += 1
    return block_masks(blocks, radius)


def block_masks(blocks: int, radius: int = RADIUS) -> list[int]:
    cuts = [64 * i // blocks for i in range(blocks + 1)]
    parts = [sum(1 << b for b in range(cuts[i], cuts[i + 1])) for i in range(blocks)]
    return [sum(parts[i] for i in chosen) for chosen in combinations(range(blocks), blocks - radius)]


def pivot_table(prints: DataFrame, pivots: int = PIVOTS) -> DataFrame:
    """``fp, d``: the fingerprints with their distances to the references."""
    refs = pivot_set(pivots).view(np.int64).tolist()
    return prints.select("fp", F.array(*[F.bit_count(F.col("fp").bitwiseXOR(F.lit(r))).cast("byte") for r in refs]).alias("d"))


def bucket_links(fp: np.ndarray, dist: np.ndarray, radius: int, also: Callable[[int, np.ndarray], np.ndarray] | None = None) -> list[tuple[int, int]]:
    """A spanning forest of the links among the fingerprints of one bucket; ``dist`` is their pivot table, ``also`` a further check of one against many."""
    bits = np.unpackbits(fp.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    middle = np.packbits(bits * 2 > len(fp), bitorder="little").view(np.uint64)[0]
    rest, out = np.argsort(np.bitwise_count(fp ^ middle), kind="stable"), []
    while len(rest) > 1:
        queue, rest = deque([rest[0]]), rest[1:]
        while queue and len(rest):
            x = queue.popleft()
            survivors = np.flatnonzero(np.abs(dist[rest, 0] - dist[x, 0]) <= radius)
            survivors = survivors[np.abs(dist[rest[survivors]] - dist[x]).max(axis=1, initial=0) <= radius]
            hit = survivors[np.bitwise_count(fp[rest[survivors]] ^ fp[x]) <= radius]
            if also is not None:
                hit = hit[also(x, rest[hit])]
            found = rest[hit]
            out += [(int(x), int(y)) for y in found]
            queue += found.tolist()
            rest = np.delete(rest, hit)
    return out


def _keys(masks: list[int]) -> Column:
    signed = [m - 2**64 if m >= 2**63 else m for m in masks]
    return F.explode(F.array(*[F.struct(F.lit(i).cast("short").alias("k"), F.col("fp").bitwiseAND(F.lit(m)).alias("key")) for i, m in enumerate(signed)]))


def buckets(table: DataFrame, n: int, radius: int = RADIUS) -> DataFrame:
    """``k, key, band, fp, d``: rows that put every two fingerprints within ``radius`` bits into one bucket; hot ones are split."""
    rows = table.select("fp", "d", _keys(block_plan(n, radius)).alias("b")).select("b.k", "b.key", F.lit(-1).cast("byte").alias("band"), "fp", "d")
    hot = cut(rows.groupBy("k", "key").count().where(F.col("count") > HOT).select("k", "key"))
    if not hot.limit(1).count():
        return rows
    members = cut(rows.join(small(hot), ["k", "key"], "left_semi").select("fp", "d").distinct())
    band = F.floor(F.col("d")[0] / (radius + 1)).cast("byte")
    split = members.select("fp", "d", _keys(block_masks(radius + FINE, radius)).alias("b"), F.array(band, (band + 1).cast("byte")).alias("band"))
    split = split.select((F.col("b.k") + 1000).cast("short").alias("k"), "b.key", F.explode("band").alias("band"), "fp", "d")
    return rows.join(small(hot), ["k", "key"], "left_anti").select("k", "key", "band", "fp", "d").unionByName(split)


def links(prints: DataFrame, n: int, radius: int = RADIUS, pivots: int = PIVOTS) -> DataFrame:
    """Links ``u, v`` among different fingerprints ``fp`` that keep every component together.

    ``n``: number of the fingerprints, for the choice of blocks.
    """

    def forest(it: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: list[pd.DataFrame] = []  # parts of the bucket that is being read

        def solve(pdf: pd.DataFrame) -> pd.DataFrame:
            fp = pdf["fp"].to_numpy(np.int64).view(np.uint64)
            dist = np.stack(pdf["d"].to_numpy()).astype(np.int8)
            first = _starts(pdf)
            size = np.diff(np.concatenate((first, [len(fp)])))
            pairs = first[size == 2]
            u, v = [], []
            if len(pairs):
                near = np.abs(dist[pairs] - dist[pairs + 1]).max(axis=1) <= radius
                a, b = fp[pairs[near]], fp[pairs[near] + 1]
                near = np.bitwise_count(a ^ b) <= radius
                u, v = [a[near]], [b[near]]
            for s, m in zip(first[size > 2].tolist(), size[size > 2].tolist(), strict=True):
                own = fp[s : s + m]
                if found := bucket_links(own, dist[s : s + m], radius):
                    x, y = np.array(found).T
                    u.append(own[x])
                    v.append(own[y])
            cat = lambda z: np.concatenate(z).view(np.int64) if z else np.empty(0, np.int64)
            return pd.DataFrame({"u": cat(u), "v": cat(v)})

        for pdf in it:
            if not len(pdf):
                continue
            if held and _key(held[0], 0) != _key(pdf, 0):
                yield solve(pd.concat(held, ignore_index=True))
                held = []
            last = int(_starts(pdf)[-1])
            if last:
                yield solve(pd.concat([*held, pdf.iloc[:last]], ignore_index=True))
                held = []
            held.append(pdf.iloc[last:])
        if held:
            yield solve(pd.concat(held, ignore_index=True))

    rows = buckets(cut(pivot_table(prints, pivots)), n, radius)
    rows = rows.repartition("k", "key", "band").sortWithinPartitions("k", "key", "band", "fp")
    return rows.mapInPandas(forest, "u long, v long").distinct()


def _key(pdf: pd.DataFrame, at: int) -> tuple:
    return tuple(pdf[c].iloc[at] for c in ("k", "key", "band"))


def _starts(pdf: pd.DataFrame) -> np.ndarray:
    """Where the buckets of sorted rows begin."""
    new = np.zeros(len(pdf), bool)
    new[:1] = True
    for c in ("k", "key", "band"):
        x = pdf[c].to_numpy()
        new[1:] |= x[1:] != x[:-1]
    return np.flatnonzero(new)


def near_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", radius: int = RADIUS) -> DataFrame:
    """``doc_id, fingerprint, component_id, _x``, one row per row of ``docs``."""
    rows = cut(fingerprints(docs, id_col, text_col))
    least = cut(rows.groupBy("fp").agg(F.min("_id").alias("_least")))
    roots = components(links(least.select("fp"), least.count(), radius))
    grouped = least.join(roots.withColumnRenamed("node", "fp"), "fp")
    joint = grouped.groupBy("root").agg(F.min("_least").alias("component_id"))
    labels = grouped.join(joint, "root").select("fp", F.col("component_id").alias("_c"))
    # a table of its own: the join with a hot fingerprint's rows then reads plain exchanges, which adaptive execution can split
    labels = cut(least.join(labels, "fp", "left").select("fp", F.coalesce("_c", "_least").alias("component_id")))
    return rows.join(labels, "fp").select(F.col("_id").alias("doc_id"), F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id", "_x")


def shingle_set(text: str | None, words: int = NEAR_WORDS) -> np.ndarray:
    """Sorted different XXH64 hashes of the word shingles; a text with fewer words is one shingle."""
    parts = (text or "").encode("utf-8", "surrogatepass").lower().split()
    line = b" ".join(parts)
    gaps = np.flatnonzero(np.frombuffer(line, np.uint8) == 32)
    starts = np.concatenate(([0], gaps + 1))[: max(1, len(parts) - words + 1)].tolist()
    ends = np.concatenate((gaps, [len(line)]))[words - 1 :].tolist() or [len(line)]
    digest = xxhash.xxh64_intdigest
    return np.unique(np.fromiter((digest(line[a:b], SEED) for a, b in zip(starts, ends, strict=True)), np.uint64, len(starts)))


def near_plan(n: int, radius: int | None = None) -> tuple[int, int]:
    """Bits of a block and number of fingerprints for ``n`` different sets."""
    radius, same = NEAR_RADIUS if radius is None else radius, 1 - NEAR_RATE
    bits = min(max(ceil(log2(max(n, 1) / (FULL if n <= GROUP else HOT))), 8), 21)  # dealt rows cost more than larger buckets
    within = lambda m: sum(comb(m, d) * NEAR_RATE**d * same ** (m - d) for d in range(min(m, radius) + 1))
    met = sum((-1) ** (j + 1) * comb(64 // bits, j) * same ** (j * bits) * within(64 - j * bits) for j in range(1, 64 // bits + 1))
    return bits, max(CHECKED, ceil(log(NEAR_MISS) / log(1 - met))) if met > 0 else CHECKED


def wide_print(shingles: np.ndarray, count: int) -> np.ndarray:
    """``count`` independent fingerprints of a set of shingle hashes: bits set in more than half the hashes, each mixed anew for each fingerprint."""
    odd = np.random.default_rng(11).integers(0, 2**63, count, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
    total = np.zeros(64 * count, np.int64)
    for i in range(0, len(shingles), 255):  # sums of one part fit a byte
        x = shingles[i : i + 255, None] * odd
        for shift, factor in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
            x ^= x >> np.uint64(shift)
            x *= np.uint64(factor)
        x ^= x >> np.uint64(31)
        total += np.unpackbits(x.view(np.uint8), axis=1, bitorder="little").sum(0, dtype=np.uint8)
    return np.packbits(total * 2 > len(shingles), bitorder="little").view("<u8")


def block_links(own: np.ndarray, wide: np.ndarray, dist: np.ndarray, bits: int, blocks: list[int], radius: int, far: int) -> list[tuple[int, int]]:
    """A spanning forest of the pairs that share a block of ``own`` and differ in at most ``radius`` bits of it and ``far`` of ``wide``."""
    up, out = np.arange(len(own)), []

    def top(x: int) -> int:
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    def link(x: int, y: int) -> None:
        a, b = top(x), top(y)
        if a != b:
            up[max(a, b)] = min(a, b)
            out.append((x, y))

    pivot = dist[:, dist.std(axis=0).argmax()].astype(np.int16)  # the reference that tells most apart
    for block in blocks:
        key = own >> np.uint64(block * bits) & np.uint64((1 << bits) - 1)
        at = np.lexsort((pivot, key))
        f, d, key = own[at], pivot[at], key[at]
        end, start = np.searchsorted(key, key, "right"), np.searchsorted(key, key)
        for s in np.unique(start[end - start > HOT]).tolist():
            part = at[s : end[s]]
            sure = lambda x, ys, part=part: np.bitwise_count(wide[part[ys]] ^ wide[part[x]]).sum(axis=1) <= far
            for x, y in bucket_links(own[part], dist[part].astype(np.int8), radius, sure):
                link(int(part[x]), int(part[y]))
        live, step = np.flatnonzero(end - start <= HOT), 1
        while len(live := live[live + step < end[live]]):
            live = live[d[live + step] - d[live] <= radius]  # in order of the pivot's distance: later ones are discarded with it
            near = live[np.bitwise_count(f[live] ^ f[live + step]) <= radius]
            x, y = at[near], at[near + step]
            new = up[x] != up[y]
            x, y = x[new], y[new]
            sure = np.bitwise_count(wide[x] ^ wide[y]).sum(axis=1) <= far
            for a, b in zip(x[sure].tolist(), y[sure].tolist(), strict=True):
                link(a, b)
            step += 1
    return out


def near_links(prints: DataFrame, n: int, bits: int, count: int) -> DataFrame:
    """Links ``u, v`` among ``node, print`` (``count`` fingerprints each) that keep every component together."""
    radius, far, refs, blocks = NEAR_RADIUS, NEAR_WIDE, pivot_set(NEAR_PIVOTS), 64 // bits
    first = min(max(ceil(log2(max(n, 1) / GROUP)), 0), bits)  # bits of a block that deal it to tasks

    def deal(it: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in it:
            wide = np.frombuffer(b"".join(pdf["print"]), "<u8").reshape(-1, count)
            rest = {f"f{i}": wide[:, i].astype(np.int64) for i in range(CHECKED)}
            for w in range(count):
                own = np.ascontiguousarray(wide[:, w])
                table = np.bitwise_count(own[:, None] ^ refs)
                row = {"node": pdf["node"], "own": own.view(np.int64), "d": np.ascontiguousarray(table).view(np.int64)[:, 0]} | rest
                for b in range(blocks if first else 1):
                    head = (own >> np.uint64((b + 1) * bits - first) & np.uint64((1 << first) - 1)).astype(np.int64)
                    yield pd.DataFrame({"g": (w * blocks + b << first) + head} | row)

    def meet(it: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        def solve(parts: list[pd.DataFrame]) -> pd.DataFrame:
            pdf = pd.concat(parts, ignore_index=True)
            node, own = pdf["node"].to_numpy(np.int64), pdf["own"].to_numpy(np.int64).view(np.uint64)
            wide = np.column_stack([pdf[f"f{i}"].to_numpy(np.int64) for i in range(CHECKED)]).view(np.uint64)
            dist = np.ascontiguousarray(pdf["d"].to_numpy(np.int64)).view(np.uint8).reshape(-1, NEAR_PIVOTS)
            chosen = [(int(pdf["g"].iloc[0]) >> first) % blocks] if first else list(range(blocks))
            pairs = np.array(block_links(own, wide, dist, bits, chosen, radius, far), np.int64).reshape(-1, 2)
            return pd.DataFrame({"u": node[pairs[:, 0]], "v": node[pairs[:, 1]]})

        held: list[pd.DataFrame] = []
        for pdf in it:
            g = pdf["g"].to_numpy()
            cuts = [0, *(np.flatnonzero(g[1:] != g[:-1]) + 1).tolist(), len(g)]
            for s, e in zip(cuts, cuts[1:], strict=False):
                if held and e > s and held[0]["g"].iloc[0] != g[s]:
                    yield solve(held)
                    held = []
                if e > s:
                    held.append(pdf.iloc[s:e])
        if held:
            yield solve(held)

    schema = "g long, node long, own long, d long, " + ", ".join(f"f{i} long" for i in range(CHECKED))
    groups = min(4 * count * (blocks << first if first else 1), 4096)  # named, so that adaptive execution leaves groups apart
    rows = prints.select("node", "print").mapInPandas(deal, schema).repartition(groups, "g").sortWithinPartitions("g")
    return rows.mapInPandas(meet, "u long, v long").distinct()


def jaccard_groups(sets: list[np.ndarray]) -> np.ndarray:
    """For each set the place of its group's first one; sets with Jaccard ``NEAR_NUM / NEAR_DEN`` or more link."""
    sizes = np.array([len(s) for s in sets])
    values, flat = np.unique(np.concatenate(sets), return_inverse=True)
    own = np.split(flat, np.cumsum(sizes)[:-1])
    group, rest, mark = np.arange(len(sets)), np.arange(len(sets)), np.zeros(len(values), bool)
    held = rest  # the sets that ``flat`` holds
    while len(rest):
        head, queue, rest = rest[0], [rest[0]], rest[1:]
        while queue and len(rest):
            x = queue.pop()
            if 2 * len(rest) < len(held):
                held, flat = rest, np.concatenate([own[y] for y in rest])
            mark[own[x]] = True
            shared = np.add.reduceat(mark[flat], np.cumsum(sizes[held]) - sizes[held], dtype=np.int64)[np.searchsorted(held, rest)]
            mark[own[x]] = False
            hit = NEAR_DEN * shared >= NEAR_NUM * (sizes[x] + sizes[rest] - shared)
            group[rest[hit]] = head
            queue += rest[hit].tolist()
            rest = rest[~hit]
    return group


def near_families(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``_id, _x, component_id``, one row per row of ``docs``: families of similar fingerprints, linked inside by exact shingle Jaccard."""
    kind = dict(docs.select(F.col(id_col).alias("_id")).dtypes)["_id"]
    n = docs.count()
    bits, count = near_plan(n)

    def signed(it: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in it:
            sets = (shingle_set(t) for t in pdf["_t"])
            found = [(xxhash.xxh3_64_intdigest(s.tobytes()), wide_print(s, count).tobytes()) for s in sets]
            node = np.array([x for x, _ in found], np.uint64).view(np.int64)
            yield pd.DataFrame({"_id": pdf["_id"], "_x": pdf["_x"], "node": node, "print": [p for _, p in found]})

    def linked(it: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held, root = {}, None

        def solve() -> pd.DataFrame:
            nodes = np.array(list(held), np.int64)
            return pd.DataFrame({"node": nodes, "head": nodes[jaccard_groups(list(held.values()))]})

        for pdf in it:
            for r, node, t in zip(pdf["root"], pdf["node"], pdf["_t"], strict=True):
                if r != root:
                    if len(held) > 1:
                        yield solve()
                    held, root = {}, r
                if node not in held:
                    held[node] = shingle_set(t)
        if len(held) > 1:
            yield solve()

    texts = docs.select(F.col(id_col).alias("_id"), F.xxhash64(text_of(text_col)).alias("_x"), text_of(text_col).alias("_t"))
    rows = cut(texts.mapInPandas(signed, f"_id {kind}, _x long, node long, print binary"))
    first = F.min(F.struct(F.col("_id").isNull().alias("none"), F.col("_id"), F.col("_x")))
    heads = cut(rows.groupBy("node").agg(first.alias("f"), F.first("print").alias("print")).select("node", "f._id", "f._x", "print"))
    roots = components(near_links(heads, n, bits, count))
    members = cut(heads.select("node", "_id", "_x").join(roots, "node"))
    family = boxed(docs, id_col, text_col).select("_i", "_h", F.col("_row").getField(text_col).alias("_t")).join(small(members), same_row())
    family = family.select("root", "node", text_of("_t").alias("_t")).repartition("root").sortWithinPartitions("root", "node")
    labels = cut(family.mapInPandas(linked, "node long, head long"))
    grouped = heads.select("node", "_id").join(labels, "node")
    least = grouped.groupBy("head").agg(F.min("_id").alias("_c"))
    found = grouped.join(least, "head").select("node", "_c")
    # a table of its own, as in near_groups
    found = cut(heads.select("node", "_id").join(found, "node", "left").select("node", F.coalesce("_c", "_id").alias("component_id")))
    return rows.join(found, "node").select("_id", "_x", "component_id")


def drop_near_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One document of each family of near copies stays, the one with the smallest id."""
    gone = near_families(docs, id_col, text_col).where(~F.col("_id").eqNullSafe(F.col("component_id"))).select("_id", "_x").distinct()
    return without(docs, cut(gone), id_col, text_col)
