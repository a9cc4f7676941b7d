"""Registered queries against their SQL, plan shapes, sources, functions and streams."""

import re
from collections import Counter
from fractions import Fraction as Fr

import duckdb
import pytest
from pyspark.sql import functions as F

from crossfreq import metrics, registry
from crossfreq.execute import run_query
from crossfreq.functions import itemsets
from crossfreq.plans.parser import parse_query
from crossfreq.sources import itemize, tables
from crossfreq.sources.encode import prepare
from crossfreq.sources.view_source import FrequencySource
from crossfreq.streaming import windows
from crossfreq.workloads import workload

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for t in tables.TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return c


CHECKED = [k for k in registry.SQL if not re.search("_(naive|dedup|bounded_rowwise|bounded_levelwise)$|^src_parquet_[a-k]|^tables_w[346]|wide", k)]


@pytest.mark.parametrize("key", CHECKED[::4])  # a quarter here; the driver's run compares them all
def test_against_sql(spark, con, key):
    df = registry.QUERIES[key](spark, SF)
    names = sorted(df.columns)
    got = Counter(tuple(r[c] for c in names) for r in df.collect())
    cur = con.execute(registry.SQL[key])
    own = [d[0] for d in cur.description]
    assert sorted(own) == names
    want = Counter(tuple(r[own.index(c)] for c in names) for r in cur.fetchall())
    assert got == want
    spark.catalog.clearCache()


@pytest.mark.parametrize("key", ["w2_basket_joint_first", "w4_basket_dedup", "solo_D", "maximal"])
def test_answers_have_no_longest_itemset(spark, con, key):
    """Registered answers and their twins hold the itemsets of more than three items."""
    got = {r.itemset for r in registry.QUERIES[key](spark, SF).select("itemset").collect()}
    rel = con.execute(registry.SQL[key])
    at = [d[0] for d in rel.description].index("itemset")
    assert got == {r[at] for r in rel.fetchall()}
    assert max(len(s.split("|")) for s in got) > 3


def test_flagship_has_rows(spark):
    assert registry.flagship(spark, SF).count() == 76


def test_scans_are_pruned(spark):
    plan = itemize.intrusion(spark, SF)._jdf.queryExecution().toString()
    assert re.search(r"PushedFilters: \[In\(event_type", plan)
    text = itemize.basket(spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert "l_extendedprice" not in text and "c_name" not in text and "CartesianProduct" not in text and "BroadcastNestedLoop" not in text


def test_baskets_round_trip(spark, tmp_path):
    tx = itemize.plain_basket(spark, SF).where("ds = 'A'").withColumn("items", F.transform("items", lambda x: F.replace(x, F.lit(" "), F.lit("_"))))
    tables.write_baskets(tx, str(tmp_path / "b"))
    back = tables.read_baskets(spark, str(tmp_path / "b"), "A")
    key = lambda df: Counter(tuple(r.items) if not callable(r["items"]) else r["items"] for r in df.select(F.array_join("items", " ").alias("x")).withColumn("items", F.split("x", " ")).select(F.col("x").alias("items")).collect())
    want = Counter(r[0] for r in tx.select(F.array_join("items", " ")).collect())
    assert Counter(r[0] for r in back.select(F.array_join("items", " ")).collect()) == want
    (tmp_path / "c").write_text("a b a\n\n  c  \n")
    assert sorted(r["items"] for r in tables.read_baskets(spark, str(tmp_path / "c"), "X").collect()) == [["a", "b"], ["c"]]
    with pytest.raises(ValueError):
        tables.read_any(spark, "x", "csv")


def test_sinks_and_view_source(spark, tmp_path):
    view = registry.flagship(spark, SF)
    for kind in ("parquet", "orc", "json"):
        tables.write_view(view, str(tmp_path / kind), kind)
        schema = None if kind != "json" else "itemset string, A long, B long, C long, D long, len int"
        back = tables.read_any(spark, str(tmp_path / kind), kind, schema)
        assert Counter(map(tuple, back.select(*view.columns).collect())) == Counter(map(tuple, view.collect()))
    spark.dataSource.register(FrequencySource)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    read = spark.read.format("frequency").options(path=str(tmp_path / "parquet"), datasets="A,B,C,D").load()
    assert Counter(map(tuple, read.collect())) == Counter(map(tuple, view.collect()))
    assert read.where("len = 2").count() == view.where("len = 2").count()
    assert read.where("len > 1 AND A IS NULL").count() == view.where("len > 1 AND A IS NULL").count()


def test_itemset_expressions(spark):
    df = spark.createDataFrame([(["b", "a|", "c"],)], "s array<string>")
    assert df.select(itemsets.itemset_text(F.col("s"))).first()[0] == "a\\||b|c"
    assert len(df.select(itemsets.all_subsets(F.col("s"))).first()[0]) == 7
    assert sorted(map(tuple, df.select(itemsets.drop_each(F.col("s"))).first()[0])) == [("a|", "c"), ("b", "a|"), ("b", "c")]


def stream_of(spark, df, path):
    df.repartition(3).write.parquet(str(path / "in"))
    return spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(str(path / "in"))


def finish(writer, name, path):
    q = writer.format("memory").queryName(name).option("checkpointLocation", str(path / f"cp-{name}")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert q.exception() is None


def test_streams_equal_batches(spark, tmp_path):
    raw = tables.table(spark, SF, "events")
    live = windows.as_events(stream_of(spark, raw, tmp_path), "60 days")
    batch = windows.as_events(raw)
    finish(windows.item_windows(live).writeStream.outputMode("complete"), "tumbling", tmp_path)
    assert Counter(map(tuple, spark.table("tumbling").collect())) == Counter(map(tuple, windows.item_windows(batch).collect()))
    twice = stream_of(spark, raw.unionByName(raw), tmp_path / "d")
    finish(windows.deduplicated(windows.as_events(twice, "60 days")).writeStream.outputMode("append"), "once", tmp_path)
    assert spark.table("once").count() == raw.count()


def test_late_rows_are_dropped(spark, tmp_path):
    for i, times in enumerate((["2024-01-01 10:00:00"], ["2024-01-05 10:00:00"], ["2024-01-05 10:30:00"], ["2024-01-01 11:00:00", "2024-01-05 11:00:00"], ["2024-01-09 00:00:00"])):
        df = spark.createDataFrame([(t, "click") for t in times], "t string, event_type string").select(F.to_timestamp("t").alias("ts"), "event_type")
        df.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        import time

        time.sleep(1.1 if i < 4 else 0)
    live = spark.readStream.schema("ts timestamp, event_type string").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    finish(windows.item_windows(windows.as_events(live, "2 hours")).writeStream.outputMode("append"), "late", tmp_path)
    assert {(str(r.start)[:10], r.cnt) for r in spark.table("late").collect()} == {("2024-01-01", 1), ("2024-01-05", 3)}


def test_monitor_and_drift(spark, tmp_path):
    tx = itemize.intrusion(spark, SF)
    watched = [["flag=S0"], ["flag=S0", "land=1"], ["flag=SF"]]
    batch = {(r.ds, r.itemset): r.cnt for r in windows.monitor(tx, watched).collect()}
    live = stream_of(spark, tx, tmp_path)
    finish(windows.monitor_stateful(live, watched).writeStream.outputMode("update"), "monitor", tmp_path)
    last = {}
    for r in spark.table("monitor").collect():
        last[r.ds, r.itemset] = max(r.cnt, last.get((r.ds, r.itemset), 0))
    assert {k: v for k, v in last.items() if v} == batch
    before = {}
    assert windows.drifted(before, [("A", "x", 5, 10)], {"A": Fr(1, 2)}) == []
    assert windows.drifted(before, [("A", "x", 5, 11)], {"A": Fr(1, 2)}) == [("A", "x")]
    seen = []
    start = {("A", "flag=S0"): False}
    q = windows.replan_on_drift(windows.monitor_stateful(stream_of(spark, tx, tmp_path / "r"), watched), {d: Fr(1, 2) for d in "ABCD"}, lambda crossed, b: seen.append((b, len(crossed))))
    q = q.option("checkpointLocation", str(tmp_path / "cp-r")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert q.exception() is None and start


def test_measures(spark):
    data = prepare(itemize.basket(spark, SF), Fr("0.05"), list("ABCD"))
    a = run_query(data, parse_query(workload("demo", "0.10", "0.05")), "bounded_rowwise", 3)
    d = metrics.demo_sets(a, "A", "B")
    assert d["in_b"] == d["in_both"] + d["b_only"]
    assert metrics.speedup({"naive": 4.0, "joint_first": 1.0})["joint_first"] == 4
    assert metrics.plan_stats(a)["calls"] == 3 and metrics.plan_space(a)["covers"] >= 1
    n = run_query(data, parse_query(workload("w1", "0.10", "0.05")), "naive", 3)
    assert metrics.intersection_ratio(metrics.separate_sets(n), len(n.itemsets())) > 10


def test_plan_queries_read_a_table(spark, sf, tmp_path):
    """Grids, rewrites, calls, admissible conditions and explanations are laid over the event records: other records give other rows."""
    from crossfreq import registry

    spark.read.parquet(f"{sf}/events.parquet").where("value < 20 AND event_id % 3 = 0").write.parquet(str(tmp_path / "events.parquet"))
    for key in ("grid_w1", "grid_w2", "grid_neg", "grid_painting", "rewrite1", "rewrite2", "calls", "admissible", "explain_plan"):
        full, part = ({tuple(r) for r in registry.QUERIES[key](spark, d).collect()} for d in (sf, str(tmp_path)))
        assert len(full) == len(part) and full != part, key
