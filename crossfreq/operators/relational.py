"""Relational operators on itemset tables: filters, joins, ranks, top lists, rollups, rules and condensed sets.

An itemset table has ``itemset`` (array of labels or codes), ``len`` and counts.
"""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from crossfreq.functions.itemsets import contains_all, drop_each
from crossfreq.functions.levels import reaches_col


def keep_len(view: DataFrame, low: int, high: int) -> DataFrame:
    return view.where(F.col("len").between(low, high))


def keep_contains(view: DataFrame, item: str) -> DataFrame:
    return view.where(F.array_contains("items", item))


def keep_superset(view: DataFrame, items: list[str]) -> DataFrame:
    """Itemsets that hold all of ``items``."""
    return view.where(contains_all(F.col("items"), F.array(*[F.lit(i) for i in items])))


def keep_subset(view: DataFrame, items: list[str]) -> DataFrame:
    """Itemsets made of ``items`` only."""
    return view.where(F.size(F.array_except("items", F.array(*[F.lit(i) for i in items]))) == 0)


def band(view: DataFrame, ds: str, low: Fraction, high: Fraction, n: int) -> DataFrame:
    """Supports from ``low`` to below ``high``."""
    return view.where(reaches_col(F.col(ds), n, low) & ~reaches_col(F.col(ds), n, high))


def item_support(tx: DataFrame) -> DataFrame:
    """``ds, item, cnt, n``: counts of single items and the dataset's size."""
    n = tx.groupBy("ds").agg(F.count("*").alias("n"))
    counts = tx.select("ds", F.explode("items").alias("item")).groupBy("ds", "item").agg(F.count("*").alias("cnt"))
    return counts.join(F.broadcast(n), "ds")  # a row for each dataset


def subset_support(tx: DataFrame, k: int) -> DataFrame:
    """Counts of all itemsets of ``k`` items that occur, without a level; for short transactions."""
    rows = tx.select("ds", "items", F.posexplode("items").alias("p1", "i1"))
    for j in range(2, k + 1):
        later = F.slice("items", F.col(f"p{j - 1}") + 2, F.size("items"))
        rows = rows.select("*", F.posexplode(later).alias("_q", f"i{j}")).withColumn(f"p{j}", F.col(f"p{j - 1}") + 1 + F.col("_q")).drop("_q")
    names = [f"i{j}" for j in range(1, k + 1)]
    return rows.groupBy("ds", *names).agg(F.count("*").alias("cnt"))


def pivot_wide(long: DataFrame, datasets: list[str]) -> DataFrame:
    """``item`` and a column of counts for each dataset; datasets are named, so no pass is spent on finding them."""
    return long.groupBy("item").pivot("ds", datasets).agg(F.sum("cnt"))


def ranked(view: DataFrame, by: list[str], count: str = "cnt", key: str = "item") -> DataFrame:
    """Row number, rank, dense rank, per cent rank and quartile of supports, the gap to the one before, and running sums.

    No task orders a whole group. Ranks follow from a table of the different counts and of the first signs of the keys that share one (both
    small); only keys that share count and first signs are ordered together.
    """
    rows = view.select(*by, key, count, F.substring(key, 1, 4).alias("_sign"))
    signs = rows.groupBy(*by, count, "_sign").agg(F.count("*").alias("_n"))
    ties = Window.partitionBy(*by, count).orderBy("_sign")
    signs = signs.withColumn("_skip", F.sum("_n").over(ties) - F.col("_n"))
    counts = signs.groupBy(*by, count).agg(F.sum("_n").alias("_m"))
    falling = Window.partitionBy(*by).orderBy(F.desc(count))
    counts = counts.select(
        *by, count, (F.sum("_m").over(falling) - F.col("_m")).alias("_before"), F.row_number().over(falling).alias("dense"), F.lag(count).over(falling).alias("_above"),
        (F.sum(F.col("_m") * F.col(count)).over(falling) - F.col("_m") * F.col(count)).alias("_sum"), F.sum("_m").over(Window.partitionBy(*by)).alias("_all"),
    )
    place = F.row_number().over(Window.partitionBy(*by, count, "_sign").orderBy(key))
    out = rows.join(signs.drop("_n"), [*by, count, "_sign"]).join(counts, [*by, count]).withColumn("_in", F.col("_skip") + place)
    at, size, wide = F.col("_before") + F.col("_in"), F.floor(F.col("_all") / 4), F.col("_all") % 4
    quartile = F.when(at <= wide * (size + 1), F.ceil(at / (size + 1))).otherwise(wide + F.ceil((at - wide * (size + 1)) / size))
    return out.select(
        *by, key, count, at.cast("int").alias("row_num"), (F.col("_before") + 1).cast("int").alias("rnk"), "dense",
        F.round(F.when(F.col("_all") > 1, F.col("_before") / (F.col("_all") - 1)).otherwise(F.lit(0.0)), 9).alias("pct"), quartile.cast("int").alias("quartile"),
        F.when(F.col("_in") == 1, F.col("_above") - F.col(count)).otherwise(F.lit(0)).cast("long").alias("gap"), (F.col("_sum") + F.col("_in") * F.col(count)).alias("running"),
    )


def topk(view: DataFrame, k: int, by: list[str], count: str = "cnt", key: str = "item", slices: int = 64) -> DataFrame:
    """The ``k`` most frequent of each group; ties by key. The best of each slice of a group first, then the best of those."""
    order = (F.desc(count), key)
    first = view.withColumn("_s", F.pmod(F.xxhash64(key), F.lit(slices))).withColumn("rk", F.row_number().over(Window.partitionBy(*by, "_s").orderBy(*order)))
    best = first.where(F.col("rk") <= k).drop("_s", "rk")
    return best.withColumn("rk", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where(F.col("rk") <= k)


def contrast(wide: DataFrame, a: str, b: str, sizes: dict[str, int]) -> DataFrame:
    """Differences and ratios of supports in two datasets."""
    fa, fb = F.col(a) / F.lit(sizes[a]), F.col(b) / F.lit(sizes[b])
    return wide.withColumn("diff", F.round(fa - fb, 9)).withColumn("growth", F.round(fa / fb, 9))


def rules(pairs: DataFrame, single: DataFrame) -> DataFrame:
    """Rules between single items of each dataset: confidence, lift and leverage. ``pairs``: ds, i1, i2, cnt; ``single``: ds, item, cnt, n.

    Single items are a broadcast or shuffle join as their size allows; each rule needs its two items' counts only.
    """
    both = pairs.select("ds", F.col("i1").alias("ante"), F.col("i2").alias("cons"), "cnt").unionByName(pairs.select("ds", F.col("i2").alias("ante"), F.col("i1").alias("cons"), "cnt"))
    a = single.select("ds", F.col("item").alias("ante"), F.col("cnt").alias("_a"), F.col("n").alias("_n"))
    c = single.select("ds", F.col("item").alias("cons"), F.col("cnt").alias("_c"))
    out, n = both.join(a, ["ds", "ante"]).join(c, ["ds", "cons"]), F.col("_n")
    return out.select("ds", "ante", "cons", "cnt", F.round(F.col("cnt") / F.col("_a"), 9).alias("confidence"), F.round(F.col("cnt") * n / (F.col("_a") * F.col("_c")), 9).alias("lift"), F.round(F.col("cnt") / n - F.col("_a") * F.col("_c") / (n * n), 9).alias("leverage"))


def maximal(view: DataFrame) -> DataFrame:
    """Frequent sets without a frequent superset; a down-closed view needs only supersets one item longer."""
    covered = view.where("size(items) > 1").select(F.explode(drop_each(F.col("items"))).alias("items")).distinct()
    return view.join(covered, "items", "left_anti")


def closed(view: DataFrame, count: str) -> DataFrame:
    """Frequent sets without a superset of the same count."""
    above = view.where("size(items) > 1").select(F.explode(drop_each(F.col("items"))).alias("items"), F.col(count).alias("_n")).groupBy("items").agg(F.max("_n").alias("_n"))
    return view.join(above, "items", "left").where(F.col("_n").isNull() | (F.col("_n") < F.col(count))).drop("_n")


def subset_join(small: DataFrame, large: DataFrame) -> DataFrame:
    """Pairs of itemsets where one holds the other, met on the smaller one's item that fewest of the larger ones have."""
    spread = large.select(F.col("items").alias("large_items"), F.explode(F.array_distinct("items")).alias("_meet"))
    often = spread.groupBy("_meet").agg(F.count("*").alias("_n"))
    s = small.select(F.col("items").alias("small_items"), F.explode(F.array_distinct("items")).alias("_meet")).join(often, "_meet")
    s = s.groupBy("small_items").agg(F.min_by("_meet", F.struct("_n", "_meet")).alias("_meet"))
    return s.join(spread, "_meet").where((F.size("small_items") < F.size("large_items")) & contains_all(F.col("large_items"), F.col("small_items"))).drop("_meet")


def asof(events: DataFrame, left: Column, right: Column, by: str, at: str, width: int = 86_400) -> DataFrame:
    """For each left event the latest earlier right event of the same key.

    A key's events are dealt to spans of ``width`` seconds; what a span starts with comes from a table of each span's last right event, so a
    key with most of the events is many tasks.
    """
    span = F.floor(F.col(at).cast("timestamp").cast("long") / width)
    seen = events.withColumn("_span", span).withColumn("_r", F.when(right, F.struct(F.col("event_id").alias("id"), F.col(at).alias("at"))))
    last = seen.groupBy(by, "_span").agg(F.max_by("_r", F.when(F.col("_r").isNotNull(), F.struct(F.col(at), F.col("event_id")))).alias("_last"))
    last = last.withColumn("_start", F.last("_last", ignorenulls=True).over(Window.partitionBy(by).orderBy("_span").rowsBetween(Window.unboundedPreceding, -1))).drop("_last")
    w = Window.partitionBy(by, "_span").orderBy(at, "event_id").rowsBetween(Window.unboundedPreceding, -1)
    return seen.join(last, [by, "_span"]).withColumn("prev", F.coalesce(F.last("_r", ignorenulls=True).over(w), "_start")).where(left).drop("_start", "_span")


def range_join(points: DataFrame, ranges: DataFrame, at: str, start: str, end: str, width: int) -> DataFrame:
    """Points in half-open ranges: both are dealt to cells of ``width`` and meet by cell; each pair appears once."""
    p = points.withColumn("_cell", F.floor(F.col(at) / width))
    cells = F.sequence(F.floor(F.col(start) / width), F.floor((F.col(end) - 1) / width))
    r = ranges.withColumn("_cell", F.explode(cells))
    return p.join(r, "_cell").where((F.col(at) >= F.col(start)) & (F.col(at) < F.col(end))).drop("_cell")


def sequences(ordered: DataFrame, by: str, at: list[str], item: str, support: float, max_len: int) -> DataFrame:
    """Frequent sequences of single items by key, the other down-closed kind of pattern: Spark ML's PrefixSpan over ordered events.

    A key's events are sorted inside its row, so a key must fit a task; patterns are ``pattern, len, freq``.
    """
    from pyspark.ml.fpm import PrefixSpan

    events = F.transform(F.array_sort(F.collect_list(F.struct(*at, item))), lambda e: F.array(e[item]))
    rows = ordered.groupBy(by).agg(events.alias("sequence"))
    found = PrefixSpan(minSupport=support, maxPatternLength=max_len, sequenceCol="sequence").findFrequentSequentialPatterns(rows)
    return found.select(F.array_join(F.flatten("sequence"), ">").alias("pattern"), F.size("sequence").alias("len"), "freq")
