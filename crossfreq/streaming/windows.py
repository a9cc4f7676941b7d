"""Windowed item supports, a monitor of fixed itemsets, drift alarms and de-duplication, for batch and streaming input alike."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from fractions import Fraction

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from crossfreq.functions.itemsets import contains_all
from crossfreq.functions.levels import reaches


def as_events(events: DataFrame, late: str | None = "2 hours") -> DataFrame:
    """Events with ``ts`` as an instant (watermarks refuse local time) and, for streams, a watermark."""
    out = events.withColumn("ts", F.col("ts").cast("timestamp"))
    return out.withWatermark("ts", late) if late and out.isStreaming else out


def item_windows(events: DataFrame, item: str = "event_type", width: str = "1 day", slide: str | None = None) -> DataFrame:
    """Support of each item in tumbling or sliding windows."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    counts = events.groupBy(w.alias("w"), item).agg(F.count("*").alias("cnt"))
    return counts.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), item, "cnt")


def sessions(events: DataFrame, gap: str = "30 minutes", by: str = "user_id") -> DataFrame:
    """Sessions of a key, with their events."""
    s = events.groupBy(F.session_window("ts", gap).alias("w"), by).agg(F.count("*").alias("cnt"))
    return s.select(by, F.col("w.start").alias("start"), F.col("w.end").alias("end"), "cnt")


def deduplicated(events: DataFrame, key: str = "event_id") -> DataFrame:
    """First arrivals only; state is dropped once the watermark has passed."""
    return events.dropDuplicatesWithinWatermark([key]) if events.isStreaming else events.dropDuplicates([key])


def monitor(tx: DataFrame, watched: list[list[str]]) -> DataFrame:
    """Running counts of fixed itemsets by dataset: the state is one number each, whatever the stream's length."""
    sets = F.explode(F.filter(F.array(*[F.array(*[F.lit(i) for i in s]) for s in watched]), lambda s: contains_all(F.col("items"), s)))
    return tx.select("ds", sets.alias("s")).groupBy("ds", F.array_join("s", "|").alias("itemset")).agg(F.count("*").alias("cnt"))


def monitor_stateful(tx: DataFrame, watched: list[list[str]]) -> DataFrame:
    """As ``monitor``, with explicit state for each dataset, told after every batch; counts stay right over restarts."""
    names = ["|".join(s) for s in watched]
    wanted = [frozenset(s) for s in watched]

    def step(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        counts = list(state.get[0]) if state.exists else [0] * (len(wanted) + 1)
        for pdf in frames:
            for items in pdf["items"]:
                have = set(items)
                counts[-1] += 1
                for i, s in enumerate(wanted):
                    counts[i] += s <= have
        state.update((counts,))
        yield pd.DataFrame({"ds": [key[0]] * len(names), "itemset": names, "cnt": counts[:-1], "n": [counts[-1]] * len(names)})

    return tx.groupBy("ds").applyInPandasWithState(step, "ds string, itemset string, cnt long, n long", "counts array<long>", "update", "NoTimeout")


def drifted(before: dict[tuple[str, str], bool], counts: list[tuple[str, str, int, int]], levels: dict[str, Fraction]) -> list[tuple[str, str]]:
    """Monitored (dataset, itemset) pairs that have crossed their level since ``before``; updates ``before``."""
    out = []
    for ds, itemset, cnt, n in counts:
        now = reaches(cnt, n, levels[ds])
        if before.get((ds, itemset), now) != now:
            out.append((ds, itemset))
        before[ds, itemset] = now
    return out


def replan_on_drift(stream: DataFrame, levels: dict[str, Fraction], again: Callable[[list[tuple[str, str]], int], None]):
    """Start a query on a ``monitor_stateful`` stream that calls ``again`` with the pairs that crossed their level in a batch."""
    before: dict[tuple[str, str], bool] = {}

    def each(df: DataFrame, batch: int) -> None:
        rows = [(r["ds"], r["itemset"], r["cnt"], r["n"]) for r in df.collect()]  # a row for each watched pair
        if crossed := drifted(before, rows, levels):
            again(crossed, batch)

    return stream.writeStream.outputMode("update").foreachBatch(each)
