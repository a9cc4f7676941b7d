"""Mixing sources to target weights over a domain - language - source tree.

Budgets go down the tree by weight. A child never gets more than its subtree can give (its tokens times the allowed epochs); what it
can't use goes to its siblings by their weights, and only a whole subtree that is full sends the rest to its parent's siblings. Each leaf
then takes whole epochs of its documents and a prefix, by tokens, of one more epoch in that epoch's seeded order.

A leaf may hold most of the corpus: where its prefix ends is found by token sums over slices of the hash range, the slice where the budget ends cut
into slices again until few rows are left; only those are ordered row by row. The end is one order key a leaf, so every row is judged by itself
and no text is shuffled.

Defined results. Null texts have no tokens: they cost nothing and belong to every whole epoch and to the prefix. Null tree values form a
branch of their own. Ties of the order are broken by id, then by the text's hash; repeated rows count as documents of their own and
are taken or left together. Empty tables give empty results. Extra columns are kept by ``mix`` and ignored by ``plan_mix``.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from crossfreq.llm.common import cut, text_of

#: Bits of the order that one round of slices looks at, and rows of a leaf that are ordered row by row.
BITS, EDGE_ROWS = 10, 5000
#: Leaves up to which budgets are shared out on the driver and broadcast; beyond it both are tables.
MAX_LEAVES = 200_000
#: The corpus's domains by source, and target weights of domains and languages (others get the last). Sources of one branch weigh the same.
DOMAINS = {"web": range(0, 9), "forum": range(9, 14), "books": range(14, 18), "reference": range(18, 20)}
DOMAIN_WEIGHTS, LANG_WEIGHTS = {"web": 0.3, "forum": 0.15, "books": 0.3, "reference": 0.25, "other": 0.05}, {"en": 0.4, "de": 0.2, "es": 0.2, "fr": 0.2, "other": 0.05}
Weights = Callable[[tuple], float] | dict[tuple, float] | None


def word_count(text: Column) -> Column:
    """Tokens of a text: runs of anything but ASCII white space."""
    return F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")).cast("long")


def share_out(budget: float, weights: list[float], room: list[float]) -> list[float]:
    """Split ``budget`` by weight among siblings, none above its room; what one can't use goes to the others by weight."""
    got, open_ = [0.0] * len(room), [i for i, r in enumerate(room) if r > 0 and weights[i] > 0]
    while open_ and budget > 1e-9:
        total = sum(weights[i] for i in open_)
        full = [i for i in open_ if room[i] - got[i] <= budget * weights[i] / total + 1e-9]
        if not full:
            for i in open_:
                got[i] += budget * weights[i] / total
            return got
        for i in full:
            budget -= room[i] - got[i]
            got[i] = room[i]
        open_ = [i for i in open_ if i not in full]
    return got


def weight_of(path: tuple, tokens: int, weights: Weights, temperature: float) -> float:
    """A path's weight: what ``weights`` says (a mapping says 1 where it has none), else its tokens to the power ``temperature``."""
    if weights is None:
        return float(tokens) ** temperature
    return float(weights.get(path, 1.0) if isinstance(weights, dict) else weights(path))


def leaf_budgets(tokens: dict[tuple, int], budget: float, weights: Weights = None, epochs: float = 1.0, temperature: float = 1.0) -> dict[tuple, int]:
    """Token budget of each leaf. ``weights``: by path (a prefix of a leaf); without any a path weighs its tokens to the power ``temperature``."""
    below: dict[tuple, int] = defaultdict(int)
    children: dict[tuple, set] = defaultdict(set)
    for leaf, n in tokens.items():
        for k in range(len(leaf) + 1):
            below[leaf[:k]] += n
            if k:
                children[leaf[: k - 1]].add(leaf[:k])
    out: dict[tuple, int] = {}
    todo = [((), min(float(budget), below[()] * epochs))] if tokens else []
    while todo:
        node, amount = todo.pop()
        if node in tokens:
            out[node] = int(amount + 1e-6)
            continue
        kids = sorted(children[node], key=str)
        w = [weight_of(c, below[c], weights, temperature) for c in kids]
        todo += zip(kids, share_out(amount, w, [below[c] * epochs for c in kids]), strict=True)
    return out


def budget_table(sums: DataFrame, levels: list[str], budget: float, weights: Weights, epochs: float, temperature: float) -> DataFrame:
    """``leaf_budgets`` as a table, ``<levels>, n, leaf_budget``, for any number of leaves.

    Among siblings in rising order of room over weight those at the front are full; one pass over that order tells how many.
    """

    def weigh(it: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in it:
            paths = zip(*[[None if pd.isna(v) else v for v in pdf[c]] for c in pdf.columns[:-1]], strict=True)
            yield pdf.assign(_w=[weight_of(p, n, weights, temperature) for p, n in zip(paths, pdf["_n"], strict=True)])

    total = sums.agg(F.sum("n")).first()[0] or 0
    amounts = sums.sparkSession.createDataFrame([(min(float(budget), total * epochs),)], "_amount double")
    for k in range(1, len(levels) + 1):
        path, above = levels[:k], levels[: k - 1]
        kids = sums.groupBy(*path).agg(F.sum("n").alias("_n"))
        kids = kids.mapInPandas(weigh, kids._jdf.schema().toDDL() + ", _w double").withColumn("_room", F.col("_n") * float(epochs))
        same = F.lit(True)
        for c in above:
            same = same & kids[c].eqNullSafe(amounts[f"_{c}"])
        kids = kids.join(amounts, same).select(*[kids[c] for c in path], "_room", "_w", "_amount").withColumn("_open", (F.col("_room") > 0) & (F.col("_w") > 0))
        siblings = Window.partitionBy(*above, "_open")
        order = siblings.orderBy(F.when(F.col("_open"), F.col("_room") / F.col("_w")), *path)
        before = F.coalesce(F.sum("_room").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))
        after = F.sum("_w").over(order.rowsBetween(0, Window.unboundedFollowing))
        kids = kids.withColumn("_full", F.col("_open") & (F.col("_amount") + 1e-9 >= before + F.when(F.col("_open"), F.col("_room") / F.col("_w")) * after))
        rest = F.col("_amount") - F.coalesce(F.sum(F.when(F.col("_full"), F.col("_room"))).over(siblings), F.lit(0.0))
        kids = kids.withColumn("_given", F.when(~F.col("_open"), F.lit(0.0)).when(F.col("_full"), F.col("_room")).otherwise(F.col("_w") * rest / F.sum(F.when(~F.col("_full"), F.col("_w"))).over(siblings)))
        amounts = cut(kids.select(*[F.col(c).alias(f"_{c}") for c in path], F.col("_given").alias("_amount")))
    return sums.join(amounts, _same(levels, [f"_{c}" for c in levels])).select(*levels, "n", F.floor(F.col("_amount") + 1e-6).alias("leaf_budget"))


def _same(levels: list[str], others: list[str]) -> Column:
    out = F.lit(True)
    for a, b in zip(levels, others, strict=True):
        out = out & F.col(a).eqNullSafe(F.col(b))
    return out


def _rows(docs: DataFrame, tree: dict[str, Column], id_col: str, text_col: str, tokens: Column | None) -> DataFrame:
    n = word_count(text_of(text_col)) if tokens is None else tokens
    return docs.select(F.col(id_col).alias("doc_id"), F.xxhash64(text_of(text_col)).alias("_x"), *[c.cast("string").alias(k) for k, c in tree.items()], n.alias("n_tokens"))


def _order(seed: int, doc_id: str = "doc_id", x: str = "_x") -> Column:
    """A leaf's seeded order in the epoch after ``_whole`` others, as a hash."""
    return F.xxhash64(F.lit(seed), F.col("_whole"), F.col(doc_id), F.col(x))


def _slice(order: Column, bits: int) -> Column:
    """The first ``bits`` bits of a hash, in the order of the hash."""
    return F.shiftrightunsigned(order.bitwiseXOR(F.lit(-(2**63))), 64 - bits)


def leaf_plan(rows: DataFrame, levels: list[str], budget: float, weights: Weights, epochs: float, temperature: float, seed: int) -> DataFrame:
    """``_k0.., leaf_budget, _whole, _bits, _last, _end``: a leaf's whole epochs, and where the prefix of one more ends: slices of ``_bits`` bits before
    ``_last`` are in, of that slice the rows up to the order key ``_end`` (null: none). ``rows``: doc_id, _x, levels, n_tokens, read more than once."""
    spark, keys = rows.sparkSession, [f"_k{i}" for i in range(len(levels))]
    sums = cut(rows.groupBy(*levels).agg(F.coalesce(F.sum("n_tokens"), F.lit(0)).alias("n")))
    found = sums.limit(MAX_LEAVES + 1).collect()
    if len(found) <= MAX_LEAVES:
        have = {tuple(r[k] for k in levels): int(r["n"]) for r in found}
        give = leaf_budgets(have, budget * sum(have.values()), weights, epochs, temperature)
        table = spark.createDataFrame([(*leaf, n, give[leaf]) for leaf, n in have.items()], ", ".join(f"{k} string" for k in keys) + ", n long, leaf_budget long")
    else:
        total = sums.agg(F.sum("n")).first()[0]
        table = budget_table(sums, levels, budget * total, weights, epochs, temperature).withColumnsRenamed(dict(zip(levels, keys, strict=True)))
    some = F.col("n") > 0
    whole = F.when(some, F.floor(F.col("leaf_budget") / F.col("n"))).otherwise(F.lit(int(epochs)))
    state = table.withColumn("_whole", whole.cast("long")).withColumn("_rest", F.when(some, F.col("leaf_budget") % F.col("n")).otherwise(F.lit(0)))
    state = cut(state.withColumn("_last", F.when(F.col("_rest") > 0, F.lit(0).cast("long"))).drop("n"))
    few = len(found) <= MAX_LEAVES
    hint = F.broadcast if few else (lambda df: df)
    bits = 0
    while True:
        inside = rows.join(hint(state.where("_last is not null")), _same(levels, keys)).withColumn("_o", _order(seed))
        inside = inside.where(_slice(F.col("_o"), bits) == F.col("_last")) if bits else inside
        if bits + BITS > 60 or bits and (inside.groupBy(*keys).count().agg(F.max("count")).first()[0] or 0) <= EDGE_ROWS:
            break
        bits += BITS
        slices = inside.groupBy(*keys, "_rest", _slice(F.col("_o"), bits).alias("_s")).agg(F.sum("n_tokens").alias("_n"))
        slices = slices.withColumn("_end", F.sum("_n").over(Window.partitionBy(*keys).orderBy("_s")))
        ends = slices.where("_end > _rest").groupBy(*keys).agg(F.min("_s").alias("_s"), F.min_by(F.col("_rest") - F.col("_end") + F.col("_n"), "_s").alias("_r"))
        ends = ends.withColumnsRenamed({k: f"{k}e" for k in keys})
        state = cut(state.join(hint(ends), _same(keys, [f"{k}e" for k in keys]), "left").select(*keys, "leaf_budget", "_whole", F.coalesce("_r", "_rest").alias("_rest"), F.col("_s").alias("_last")))
    key = F.struct("_o", "doc_id", "_x")
    upto = Window.partitionBy(*keys).orderBy(key).rangeBetween(Window.unboundedPreceding, Window.currentRow)
    ends = inside.withColumn("_key", key).withColumn("_sum", F.sum("n_tokens").over(upto)).where("_sum <= _rest").groupBy(*keys).agg(F.max("_key").alias("_end"))
    ends = ends.withColumnsRenamed({k: f"{k}e" for k in keys})
    out = cut(state.join(hint(ends), _same(keys, [f"{k}e" for k in keys]), "left").select(*keys, "leaf_budget", "_whole", F.lit(bits).alias("_bits"), "_last", "_end"))
    return hint(out)


def _copies(seed: int, bits: int, doc_id: str = "doc_id", x: str = "_x") -> Column:
    o = _order(seed, doc_id, x)
    place = _slice(o, bits) if bits else F.lit(0).cast("long")
    inside = (place < F.col("_last")) | (place == F.col("_last")) & (F.struct(o.alias("_o"), F.col(doc_id).alias("doc_id"), F.col(x).alias("_x")) <= F.col("_end"))
    return (F.col("_whole") + F.coalesce(inside, F.lit(False)).cast("long")).cast("int")


def plan_mix(docs: DataFrame, tree: dict[str, Column], budget: float = 1.0, weights: Weights = None, epochs: float = 2.0, temperature: float = 0.7, seed: int = 17, id_col: str = "doc_id", text_col: str = "text", tokens: Column | None = None) -> DataFrame:
    """``doc_id, _x, <tree levels>, n_tokens, leaf_budget, copies`` for each row; ``budget`` is a share of all tokens, copies may be 0."""
    levels, rows = list(tree), cut(_rows(docs, tree, id_col, text_col, tokens))
    plan = leaf_plan(rows, levels, budget, weights, epochs, temperature, seed)
    bits = (plan.select("_bits").first() or [0])[0]
    out = rows.join(plan, _same(levels, [f"_k{i}" for i in range(len(levels))]))
    return out.select("doc_id", "_x", *levels, "n_tokens", "leaf_budget", _copies(seed, bits).alias("copies"))


def domain_of(source: Column) -> Column:
    """The domain that a source belongs to, by the number in its name."""
    number, out = F.regexp_extract(source, "^src([0-9]+)$", 1).try_cast("int"), None
    for name, own in DOMAINS.items():
        c = number.between(own[0], own[-1])
        out = F.when(c, F.lit(name)) if out is None else out.when(c, F.lit(name))
    return out.otherwise(F.lit("other"))


def corpus_tree() -> dict[str, Column]:
    return {"domain": domain_of(F.col("source")), "lang": F.col("lang"), "source": F.col("source")}


def corpus_weights(path: tuple) -> float:
    """Target weights of the corpus's tree."""
    by = (DOMAIN_WEIGHTS, LANG_WEIGHTS, {})[len(path) - 1]
    return by.get(path[-1], by.get("other", 1.0))


def mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", budget: float = 1.0, weights: Weights = corpus_weights, epochs: float = 2.0, temperature: float = 0.7, seed: int = 17) -> DataFrame:
    """``docs`` with each row as many times as the plan takes it; the leaves' plan goes to the rows, texts stay where they are."""
    tree = corpus_tree()
    levels, rows = list(tree), cut(_rows(docs, tree, id_col, text_col, None))
    plan = leaf_plan(rows, levels, budget, weights, epochs, temperature, seed)
    bits = (plan.select("_bits").first() or [0])[0]
    placed = docs.select(F.struct(*[c.cast("string").alias(k) for k, c in tree.items()]).alias("_tree"), F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row"), F.col(id_col).alias("_i"), F.xxhash64(text_of(text_col)).alias("_h"))
    joined = placed.join(plan, _same([f"_tree.{k}" for k in levels], [f"_k{i}" for i in range(len(levels))]))
    taken = joined.select("_row", _copies(seed, bits, "_i", "_h").alias("_c")).where("_c > 0")
    return taken.select("_row", F.explode(F.sequence(F.lit(1), F.col("_c")))).select("_row.*")
