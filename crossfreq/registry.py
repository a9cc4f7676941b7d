"""All queries of the engine, each with the SQL that checks it where SQL can."""

from __future__ import annotations

from collections.abc import Callable
from fractions import Fraction

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from crossfreq import metrics
from crossfreq.baselines import two_way
from crossfreq.execute import PATTERNS, least_level, mine_sql, run_query, run_tables
from crossfreq.explain import explain
from crossfreq.functions import udfs
from crossfreq.functions.itemsets import all_subsets, itemset_text
from crossfreq.functions.levels import level
from crossfreq.operators import algebra, frames, mining, relational
from crossfreq.oracle import FAMILY_SQL, condition_sql, counts_sql, query_sql, reach
from crossfreq.plans.conditions import InadmissibleQuery, compile_query, rewrite_counts, rewrite_negatives, to_dnf
from crossfreq.plans.cost import SampledCost
from crossfreq.plans.parser import parse_query
from crossfreq.plans.strategies import STRATEGIES, equivalents
from crossfreq.session import cut
from crossfreq.sources import encode
from crossfreq.sources.itemize import FAMILIES, ORDERED, as_baskets, basket_lines, regional_lines
from crossfreq.sources.tables import TABLES, from_rows, table
from crossfreq.streaming import windows
from crossfreq.workloads import RUNS, SINGLE_RUNS, workload

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def add(key: str, fn: Query, sql: str | None = None) -> None:
    if key in QUERIES:
        raise ValueError(f"two queries are named {key}")
    QUERIES[key] = fn
    if sql:
        SQL[key] = sql


# ---- workloads under every strategy -------------------------------------------------------------------------------


def _run(family: str, text: str, strategy: str, max_len: int | None) -> Query:
    patterns = "sequences" if family in ORDERED else "itemsets"
    return lambda spark, sf_dir: mine_sql(spark, FAMILIES[family](spark, sf_dir), text, strategy, max_len, patterns=patterns)


for _family, _names, _pairs, _strategies in RUNS:
    for _w in _names:
        for _a1, _a2 in _pairs:
            _text = workload(_w, _a1, _a2)
            _tag = "" if (_family, _a1) in (("basket", "0.10"), ("census", "0.10"), ("intrusion", "0.60"), ("wide", "0.003"), ("session", "0.20")) else f"_{_a1[2:]}"
            _sql = query_sql(_family, _text, None)
            for _s in _strategies:
                add(f"{_w}_{_family}{_tag}_{_s}", _run(_family, _text, _s, None), _sql)
for _key, _family, _w, _a1, _a2, _s in SINGLE_RUNS:
    _text = workload(_w, _a1, _a2)
    add(_key, _run(_family, _text, _s, None), query_sql(_family, _text, None))
add("w2_three", _run("basket", workload("w2", "0.10", "0.05"), "joint_first", 3), query_sql("basket", workload("w2", "0.10", "0.05"), 3))
_HINTED = workload("w5", "0.10", "0.05").replace("SELECT", "SELECT /*+ STRATEGY(bounded_levelwise) */", 1)
add("hinted", lambda spark, sf_dir: mine_sql(spark, FAMILIES["basket"](spark, sf_dir), _HINTED, None, None), query_sql("basket", workload("w5", "0.10", "0.05"), None))
#: What is asked of the itemsets themselves: text after the condition, and the SQL that picks the same rows of the unlimited answer.
LIMITS = {
    "holds": ("HAVING holds(F.I, 'd=1') AND length(F.I) >= 2", "list_contains(items, 'd=1') AND len >= 2"),
    "within": ("HAVING within(F.I, 'd=0', 'd=1', 't=PROMO', 't=SMALL', 'b=7') AND length(F.I) <= 3", "len <= 3 AND len(list_filter(items, lambda x: x NOT IN ('d=0', 'd=1', 't=PROMO', 't=SMALL', 'b=7'))) = 0"),
    "without": ("HAVING without(F.I, 't=PROMO', 'd=1')", "NOT list_has_any(items, ['t=PROMO', 'd=1'])"),
    "maximal": ("MAXIMAL", "NOT EXISTS (SELECT 1 FROM a b WHERE b.len > a.len AND list_has_all(b.items, a.items))"),
    "holds_maximal": ("HAVING holds(F.I, 't=PROMO') MAXIMAL", "list_contains(items, 't=PROMO') AND NOT EXISTS (SELECT 1 FROM a b WHERE b.len > a.len AND list_has_all(b.items, a.items))"),
}
for _key, (_more, _pick) in LIMITS.items():
    _text = workload("w4", "0.10", "0.05")
    add(f"limit_{_key}", _run("basket", f"{_text} {_more}", "bounded_rowwise", None), f"WITH a AS (SELECT *, string_split(itemset, '|') AS items FROM ({query_sql('basket', _text, None)})) SELECT itemset, len, A, B, C, D FROM a WHERE {_pick}")

_text = workload("w4", "0.20", "0.10")
add("limit_sequences", _run("session", f"{_text} HAVING holds(F.I, 'click') AND without(F.I, 'error') AND length(F.I) >= 2", "joint_first", None), f"WITH a AS (SELECT *, string_split(itemset, '|') AS items FROM ({query_sql('session', _text, None)})) SELECT itemset, len, A, B, C, D FROM a WHERE list_contains(items, 'click') AND NOT list_contains(items, 'error') AND len >= 2")


def _sequence_tables(spark: SparkSession, sf_dir: str) -> DataFrame:
    q = parse_query(workload("w2", "0.20", "0.10"))
    return run_tables(encode.prepare_tables(FAMILIES["session"](spark, sf_dir), least_level(q), list("ABCD"), PATTERNS["sequences"]), q, "bounded_rowwise")


add("tables_sequences", _sequence_tables, query_sql("session", workload("w2", "0.20", "0.10"), None))

# ---- the calls one by one, on baskets -----------------------------------------------------------------------------

HIGH, LOW, DEEP = level("0.10"), level("0.05"), None
COUNTS = counts_sql("basket", DEEP, LOW)


def data_of(spark: SparkSession, sf_dir: str, family: str = "basket", least: Fraction = LOW, datasets: str = "ABCD", **options) -> mining.Prepared:
    return encode.prepare(FAMILIES[family](spark, sf_dir), least, list(datasets), **options)


def on_data(use, *args, **options):
    """``use(data)`` over prepared baskets, which are given back afterwards; its result must not read them any more."""
    data = data_of(*args, **options)
    try:
        return use(data)
    finally:
        encode.release(data)


def as_view(data: mining.Prepared, found: dict, datasets: str) -> DataFrame:
    """``itemset, len`` and counts, from a call's result."""
    rows = []
    for s, c in found.items():
        counts = (c,) if isinstance(c, int) else tuple(c.get(d) for d in datasets)
        rows.append(("|".join(sorted(data.vocab[i] for i in s)), len(s), *counts))
    return data.tx.sparkSession.createDataFrame(rows, "itemset string, len int, " + ", ".join(f"{d} long" for d in datasets))


def _solo(ds: str, alpha: Fraction = HIGH) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return on_data(lambda data: as_view(data, mining.mine_solo(data, ds, alpha, DEEP), ds), spark, sf_dir)

    return run


for _d in "ABCD":
    add(f"solo_{_d}", _solo(_d), COUNTS + f"SELECT itemset, len, {_d} FROM c WHERE {reach(_d, HIGH)}")


def _bounded(mode: str, ds: str = "B", alpha: Fraction = LOW) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return on_data(lambda data: as_view(data, mining.mine_bounded(data, ds, alpha, set(mining.mine_solo(data, "A", HIGH, DEEP)), mode, DEEP), ds), spark, sf_dir)

    return run


_IN_A = COUNTS + f"SELECT itemset, len, {{d}} FROM c WHERE {reach('A', HIGH)} AND {{r}}"
add("bounded_levelwise_call", _bounded("levelwise"), _IN_A.format(d="B", r=reach("B", LOW)))
add("bounded_onepass_call", _bounded("onepass"), _IN_A.format(d="B", r=reach("B", LOW)))
add("bounded_zero", _bounded("auto", "C", level(0)), _IN_A.format(d="C", r="TRUE"))


def _joint(datasets: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return on_data(lambda data: as_view(data, mining.mine_joint(data, {d: HIGH for d in datasets}, DEEP), datasets), spark, sf_dir)

    return run


for _set in ("A", "AB", "CD", "ABCD"):
    add(f"joint_{_set}", _joint(_set), COUNTS + f"SELECT itemset, len, {', '.join(_set)} FROM c WHERE {' AND '.join(reach(d, HIGH) for d in _set)}")


def _count_closure(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts in D of the down-closure of A's maximal sets: all of A's frequent sets."""

    def counted(data: mining.Prepared) -> DataFrame:
        found = mining.mine_solo(data, "A", HIGH, DEEP)
        top = [s for s in found if not any(len(o) == len(s) + 1 and set(s) < set(o) for o in found)]
        return as_view(data, mining.count_support(data, "D", mining.down_closure(top)), "D")

    return on_data(counted, spark, sf_dir)


add("count_closure", _count_closure, _IN_A.format(d="D", r="TRUE"))


def _kernel(name: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        miner = {"fpgrowth": mining.mine_fpgrowth, "twopass": mining.mine_twopass}.get(name, mining.mine_solo)
        return on_data(lambda data: as_view(data, miner(data, "A", HIGH, DEEP), "A"), spark, sf_dir, kernel=name if name in ("scan", "blocks", "prefix_join") else "auto", squeeze=name == "blocks")

    return run


for _k in ("scan", "blocks", "prefix_join", "fpgrowth", "twopass"):
    add(f"kernel_{_k}", _kernel(_k), SQL["solo_A"])


def _tables(name: str, strategy: str, family: str = "basket", a1: str = "0.10", a2: str = "0.05") -> Query:
    q = parse_query(workload(name, a1, a2))
    return lambda spark, sf_dir: on_data(lambda data: run_tables(data, q, strategy), spark, sf_dir, family, least_level(q))


for _w, _s in (("w1", "joint_first"), ("w3", "bounded_rowwise"), ("w4", "naive"), ("w6", "bounded_levelwise")):
    add(f"tables_{_w}", _tables(_w, _s), SQL[f"{_w}_basket_{_s}"])
add("tables_wide", _tables("w3", "joint_first", "wide", "0.003", "0.001"), SQL["w3_wide_joint_first"])


def _joined(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The path for vocabularies beyond the driver: codes by a join, everything in tables."""
    q = parse_query(workload("w1", "0.003", "0.001"))
    return run_tables(encode.prepare_tables(FAMILIES["wide"](spark, sf_dir), least_level(q), list("ABCD")), q, "bounded_rowwise")


add("tables_joined", _joined, SQL["w1_wide_bounded_rowwise"])
for _first in ("A", "B", "both"):
    add(f"two_way_{_first}", lambda spark, sf_dir, first=_first: on_data(lambda d: as_view(d, two_way(d, "A", "B", HIGH, first, DEEP), "AB"), spark, sf_dir), SQL["joint_AB"])

# ---- the algebra on tables ----------------------------------------------------------------------------------------


def solo_views(spark: SparkSession, sf_dir: str, alpha: Fraction = HIGH, datasets: str = "ABCD") -> tuple[list[DataFrame], dict[str, int]]:
    """Views ``itemset, <dataset>`` of each dataset, mined in one go."""
    tasks = [mining.Task({d: alpha}) for d in datasets]

    def views(data: mining.Prepared) -> tuple[list[DataFrame], dict[str, int]]:
        mining.mine_many(data, tasks, DEEP)
        return [as_view(data, t.found, d).drop("len") for t, d in zip(tasks, datasets, strict=True)], data.sizes

    return on_data(views, spark, sf_dir)


def _view(build, alpha: Fraction = HIGH, datasets: str = "ABCD") -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        views, sizes = solo_views(spark, sf_dir, alpha, datasets)
        return build(views, sizes)

    return run


def _known(ds: str, alpha: Fraction = HIGH) -> str:
    return f"CASE WHEN {reach(ds, alpha)} THEN {ds} END AS {ds}"


_ALL, _ANY = " AND ".join(reach(d, HIGH) for d in "ABCD"), " OR ".join(reach(d, HIGH) for d in "ABCD")
add("meet2", _view(lambda v, n: algebra.meet(*v), datasets="AB"), COUNTS + f"SELECT itemset, A, B FROM c WHERE {reach('A', HIGH)} AND {reach('B', HIGH)}")
add("meet4", _view(lambda v, n: algebra.meet(*v)), COUNTS + f"SELECT itemset, A, B, C, D FROM c WHERE {_ALL}")
add("blend2", _view(lambda v, n: algebra.blend(*v), datasets="AB"), COUNTS + f"SELECT itemset, {_known('A')}, {_known('B')} FROM c WHERE {reach('A', HIGH)} OR {reach('B', HIGH)}")
add("blend4", _view(lambda v, n: algebra.blend(*v)), COUNTS + f"SELECT itemset, {', '.join(_known(d) for d in 'ABCD')} FROM c WHERE {_ANY}")
_DIST = COUNTS + f"SELECT itemset, A, {_known('B')}, {_known('C')} FROM c WHERE {reach('A', HIGH)} AND ({reach('B', HIGH)} OR {reach('C', HIGH)})"
add("lemma1_factored", _view(lambda v, n: algebra.meet(v[0], algebra.blend(v[1], v[2])), datasets="ABC"), _DIST)
add("lemma1_spread", _view(lambda v, n: algebra.blend(algebra.meet(v[0], v[1]), algebra.meet(v[0], v[2])), datasets="ABC"), _DIST)
add("semi_bound", _view(lambda v, n: v[1].join(v[0].select("itemset"), "itemset", "left_semi"), datasets="AB"), COUNTS + f"SELECT itemset, B FROM c WHERE {reach('A', HIGH)} AND {reach('B', HIGH)}")
add("anti_rare", _view(lambda v, n: algebra.rare_in(v[0], v[1]), datasets="AB"), COUNTS + f"SELECT itemset, A FROM c WHERE {reach('A', HIGH)} AND NOT {reach('B', HIGH)}")
add("contain_solo", _view(lambda v, n: algebra.keep(v[0], "A", HIGH, n["A"]), LOW, "A"), COUNTS + f"SELECT itemset, A FROM c WHERE {reach('A', HIGH)}")
add("contain_joint", _view(lambda v, n: algebra.serve(algebra.meet(*v), {"A": HIGH, "B": HIGH}, n), LOW, "AB"), SQL["meet2"])
add("contain_bounded", _view(lambda v, n: algebra.serve(v[1], {"B": HIGH}, n, algebra.keep(v[0], "A", HIGH, n["A"])), LOW, "AB"), SQL["semi_bound"])

_DIRECT = COUNTS + f"SELECT itemset, A FROM c WHERE {reach('A', HIGH)} AND NOT {reach('B', LOW)}"


def _lemma2(build) -> Query:
    """A clause with a negative, by set difference and by its rewrite: positive part, its meet with the negated dataset, final check."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        (a, b), sizes = solo_views(spark, sf_dir, LOW, "AB")
        return build(algebra.keep(a, "A", HIGH, sizes["A"]), b, sizes).select("itemset", "A")

    return run


add("lemma2_direct", _lemma2(lambda a, b, n: algebra.rare_in(a, b)), _DIRECT)
add("lemma2_rewritten", _lemma2(lambda a, b, n: algebra.residual_filter(algebra.blend(a, algebra.meet(a, b)), parse_query("SELECT F.I FROM Frequency(I, A, B) F WHERE F.A >= 0.10 AND F.B < 0.05").cond, n)), _DIRECT)

# ---- relational operators on a wide view: what is frequent anywhere, with all counts ------------------------------

WIDE_TEXT = "SELECT F.I, exact(F.A), exact(F.B), exact(F.C), exact(F.D) FROM Frequency(I, A, B, C, D) F WHERE F.A >= 0.10 OR F.B >= 0.10 OR F.C >= 0.10 OR F.D >= 0.10"
WIDE_SQL = counts_sql("plain_basket", None, HIGH) + f", v AS (SELECT itemset, string_split(itemset, '|') AS items, len, A, B, C, D, nA, nB, nC, nD FROM c WHERE {_ANY}) "


def wide(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, dict[str, int]]:
    q = parse_query(WIDE_TEXT)
    view, sizes = on_data(lambda data: (run_query(data, q, "dedup").frame(), data.sizes), spark, sf_dir, "plain_basket", least_level(q))
    return view.withColumn("items", F.split("itemset", r"\|")), sizes


def on_wide(key: str, build, select: str) -> None:
    add(key, lambda spark, sf_dir: build(*wide(spark, sf_dir)), WIDE_SQL + select)


_COLS = ["itemset", "len", "A", "B", "C", "D"]
_C = ", ".join(_COLS)
on_wide("keep_level", lambda v, n: algebra.keep(v, "A", level("0.15"), n["A"]).select(*_COLS), f"SELECT {_C} FROM v WHERE {reach('A', '0.15')}")
on_wide("keep_len", lambda v, n: relational.keep_len(v, 2, 2).select(*_COLS), f"SELECT {_C} FROM v WHERE len = 2")
on_wide("keep_contains", lambda v, n: relational.keep_contains(v, "t=PROMO").select(*_COLS), f"SELECT {_C} FROM v WHERE list_contains(items, 't=PROMO')")
on_wide("keep_superset", lambda v, n: relational.keep_superset(v, ["d=1", "t=PROMO"]).select(*_COLS), f"SELECT {_C} FROM v WHERE list_contains(items, 't=PROMO') AND list_contains(items, 'd=1')")
on_wide("keep_subset", lambda v, n: relational.keep_subset(v, ["d=1", "d=2", "t=PROMO"]).select(*_COLS), f"SELECT {_C} FROM v WHERE len(list_filter(items, lambda x: x NOT IN ('d=1', 'd=2', 't=PROMO'))) = 0")
on_wide("band_view", lambda v, n: relational.band(v, "A", HIGH, level("0.20"), n["A"]).select(*_COLS), f"SELECT {_C} FROM v WHERE {reach('A', HIGH)} AND NOT {reach('A', '0.20')}")
on_wide("maximal", lambda v, n: relational.maximal(v).select(*_COLS), f"SELECT {_C} FROM v WHERE NOT EXISTS (SELECT 1 FROM v w WHERE w.len = v.len + 1 AND list_has_all(w.items, v.items))")
on_wide("closed", lambda v, n: relational.closed(v, "A").select(*_COLS), f"SELECT {_C} FROM v WHERE NOT EXISTS (SELECT 1 FROM v w WHERE w.len = v.len + 1 AND list_has_all(w.items, v.items) AND w.A >= v.A)")
on_wide("subset_join", lambda v, n: relational.subset_join(v, v).select(F.array_join("small_items", "|").alias("small"), F.array_join("large_items", "|").alias("large")), "SELECT s.itemset AS small, b.itemset AS large FROM v s JOIN v b ON s.len < b.len AND list_has_all(b.items, s.items)")
on_wide("down_closure", lambda v, n: v.where("len = 2").select(F.explode(all_subsets(F.col("items"))).alias("s")).distinct().select(itemset_text(F.col("s")).alias("itemset")), "SELECT itemset FROM v WHERE len = 2 UNION SELECT unnest(items) FROM v WHERE len = 2")
on_wide("topk_contrast", lambda v, n: relational.contrast(v, "A", "B", n).orderBy(F.desc("diff"), "itemset").limit(20).select("itemset", "diff", "growth"), "SELECT itemset, round(A / nA - B / nB, 9) AS diff, round((A / nA) / (B / nB), 9) AS growth FROM v ORDER BY diff DESC, itemset LIMIT 20")
on_wide("cand_prefix", lambda v, n: frames.longer(v.where("len = 1").select(F.col("items").alias("itemset"))).select(F.array_join("itemset", "|").alias("itemset")), "SELECT a.itemset || '|' || b.itemset AS itemset FROM v a JOIN v b ON a.len = 1 AND b.len = 1 AND a.itemset < b.itemset")
on_wide("as_json", lambda v, n: v.select("itemset", F.to_json("items").alias("js")), "SELECT itemset, CAST(to_json(items) AS VARCHAR) AS js FROM v")
on_wide("udf_label", lambda v, n: v.select("itemset", udfs.label_text("items").alias("label")), "SELECT itemset, itemset AS label FROM v")
on_wide("as_map", lambda v, n: v.select("itemset", F.map_from_arrays(F.array(*[F.lit(d) for d in "ABCD"]), F.array(*"ABCD")).alias("m")).select("itemset", F.element_at("m", "B").alias("b"), F.size(F.map_keys("m")).alias("k")), "SELECT itemset, B AS b, 4 AS k FROM v")


def _set_op(op: str, column: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        (a, b), _ = solo_views(spark, sf_dir, datasets="AB")
        cols = {"itemset": F.col("itemset"), "len": F.size(F.split("itemset", r"\|"))}[column].alias(column)
        return getattr(a.select(cols), op)(b.select(cols))

    return run


for _key, _op, _word, _col in (("set_union", "union", "UNION ALL", "itemset"), ("set_intersect", "intersect", "INTERSECT", "itemset"), ("set_except", "subtract", "EXCEPT", "itemset"), ("set_intersect_all", "intersectAll", "INTERSECT ALL", "len"), ("set_except_all", "exceptAll", "EXCEPT ALL", "len")):
    add(_key, _set_op(_op, _col), COUNTS + f"SELECT {_col} FROM c WHERE {reach('A', HIGH)} {_word} SELECT {_col} FROM c WHERE {reach('B', HIGH)}")

# ---- itemizers, encoding and supports -----------------------------------------------------------------------------


def _tx_sql(family: str) -> str:
    return f"WITH {FAMILY_SQL[family].strip()} SELECT tx.ds, CAST(tx.tid AS VARCHAR) AS tid, coalesce(string_agg(item, '|' ORDER BY {'p' if family in ORDERED else 'item'}), '') AS items FROM tx LEFT JOIN items USING (ds, tid) GROUP BY tx.ds, tx.tid"


for _family in FAMILIES:
    add(f"tx_{_family}", lambda spark, sf_dir, family=_family: FAMILIES[family](spark, sf_dir).select("ds", "tid", F.array_join("items", "|").alias("items")), _tx_sql(_family))


def _plain(build) -> Query:
    return lambda spark, sf_dir: build(FAMILIES["plain_basket"](spark, sf_dir))


_PLAIN = f"WITH {FAMILY_SQL['plain_basket'].strip()}, n AS (SELECT ds, count(*) AS n FROM tx GROUP BY ds), s AS (SELECT ds, item, count(*) AS cnt FROM items GROUP BY ds, item)"
_PAIRS = ", p AS (SELECT a.ds, a.item AS i1, b.item AS i2, count(*) AS cnt FROM items a JOIN items b ON a.ds = b.ds AND a.tid = b.tid AND a.item < b.item GROUP BY a.ds, a.item, b.item)"
add("vocab", _plain(encode.vocabulary), _PLAIN + " SELECT item, CAST(row_number() OVER (ORDER BY sum(cnt) DESC, item) - 1 AS INTEGER) AS code, CAST(sum(cnt) AS BIGINT) AS cnt FROM s GROUP BY item")
add("item_support", _plain(relational.item_support), _PLAIN + " SELECT ds, item, cnt, n FROM s JOIN n USING (ds)")
add("pair_support", _plain(lambda tx: relational.subset_support(tx, 2)), _PLAIN + _PAIRS + " SELECT ds, i1, i2, cnt FROM p")
add("triple_support", _plain(lambda tx: relational.subset_support(tx, 3)), _PLAIN + " SELECT a.ds, a.item AS i1, b.item AS i2, c.item AS i3, count(*) AS cnt FROM items a JOIN items b ON a.ds = b.ds AND a.tid = b.tid AND a.item < b.item JOIN items c ON a.ds = c.ds AND a.tid = c.tid AND b.item < c.item GROUP BY ALL")
add("pivot_wide", _plain(lambda tx: relational.pivot_wide(relational.item_support(tx), list("ABCD"))), _PLAIN + " SELECT item, " + ", ".join(f"CAST(sum(cnt) FILTER (WHERE ds = '{d}') AS BIGINT) AS {d}" for d in "ABCD") + " FROM s GROUP BY item")
_RANKS = ", row_number() OVER w AS row_num, rank() OVER t AS rnk, dense_rank() OVER t AS dense, round(percent_rank() OVER t, 9) AS pct, ntile(4) OVER w AS quartile, lag(cnt) OVER w - cnt AS gap, CAST(sum(cnt) OVER (PARTITION BY ds ORDER BY cnt DESC, item ROWS UNBOUNDED PRECEDING) AS BIGINT) AS running"
_WINS = " WINDOW w AS (PARTITION BY ds ORDER BY cnt DESC, item), t AS (PARTITION BY ds ORDER BY cnt DESC)"
add("rank_itemset", _plain(lambda tx: relational.ranked(relational.item_support(tx), ["ds"])), _PLAIN + f" SELECT ds, item, cnt{_RANKS} FROM s{_WINS}")
add("topk_support", _plain(lambda tx: relational.topk(relational.item_support(tx).drop("n"), 5, ["ds"])), _PLAIN + " SELECT ds, item, cnt, row_number() OVER (PARTITION BY ds ORDER BY cnt DESC, item) AS rk FROM s QUALIFY rk <= 5")
add("item_counts", _plain(encode.item_counts), _PLAIN + " SELECT ds, item, cnt FROM s UNION ALL SELECT ds, NULL, n FROM n")


def _encoded(squeeze: bool) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        def told(data: mining.Prepared) -> DataFrame:
            names = F.array(*[F.lit(x) for x in data.vocab])
            rows = data.tx.select("ds", F.array_join(F.array_sort(F.transform("items", lambda i: F.get(names, i))), "|").alias("items"), "w")
            return cut(rows if squeeze else rows.groupBy("ds", "items").agg(F.sum("w").alias("w")))

        return on_data(told, spark, sf_dir, "plain_basket", level("0.5"), squeeze=squeeze)

    return run


_TRIM = _PLAIN + ", k AS (SELECT DISTINCT item FROM s JOIN n USING (ds) WHERE cnt * 2 >= n), j AS (SELECT ds, tid, string_agg(item, '|' ORDER BY item) AS items FROM items WHERE item IN (SELECT item FROM k) GROUP BY ds, tid) SELECT ds, items, count(*) AS w FROM j GROUP BY ds, items"
add("encode_trim", _encoded(False), _TRIM)
add("encode_compact", _encoded(True), _TRIM)
add("vocab_approx", _plain(lambda tx: tx.select("ds", F.explode("items").alias("item")).groupBy("ds").agg(F.approx_count_distinct("item", 0.01).alias("items"))))


def _segments(kind: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows = regional_lines(spark, sf_dir).select("ds", F.col("c_mktsegment").alias("seg"), F.concat(F.lit("t="), "p_type").alias("item"))
        if kind == "gsets":
            g = rows.groupingSets([[F.col("ds"), F.col("item")], [F.col("seg"), F.col("item")], [F.col("item")]], "ds", "seg", "item")
        else:
            g = getattr(rows, kind)("ds", "seg", "item")
        return g.agg(F.count("*").alias("cnt"))

    return run


_SEG = f"WITH {FAMILY_SQL['plain_basket'].strip()}, q AS (SELECT ds, c_mktsegment AS seg, 't=' || p_type AS item FROM l) SELECT ds, seg, item, count(*) AS cnt FROM q GROUP BY "
add("support_rollup", _segments("rollup"), _SEG + "ROLLUP (ds, seg, item)")
add("support_cube", _segments("cube"), _SEG + "CUBE (ds, seg, item)")
add("support_gsets", _segments("gsets"), _SEG + "GROUPING SETS ((ds, item), (seg, item), (item))")


def _rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    tx = FAMILIES["plain_basket"](spark, sf_dir)
    return relational.rules(relational.subset_support(tx, 2), relational.item_support(tx))


_RULES = ", r AS (SELECT x.ds, x.i1 AS ante, x.i2 AS cons, x.cnt, round(x.cnt / a.cnt, 9) AS confidence, round(x.cnt * n.n / (a.cnt * c.cnt), 9) AS lift, round(x.cnt / n.n - a.cnt * c.cnt / (n.n * n.n), 9) AS leverage FROM (SELECT ds, i1, i2, cnt FROM p UNION ALL SELECT ds, i2, i1, cnt FROM p) x JOIN s a ON a.ds = x.ds AND a.item = x.i1 JOIN s c ON c.ds = x.ds AND c.item = x.i2 JOIN n ON n.ds = x.ds)"


def _rules_contrast(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = _rules(spark, sf_dir)
    wide = r.groupBy("ante", "cons").pivot("ds", list("ABCD")).agg(F.max("confidence"))
    return wide.select("ante", "cons", *[F.col(d).alias(f"conf_{d.lower()}") for d in "ABCD"], F.round(F.col("A") - F.col("B"), 9).alias("diff"))


add("rules", _rules, _PLAIN + _PAIRS + _RULES + " SELECT * FROM r")
add("rules_contrast", _rules_contrast, _PLAIN + _PAIRS + _RULES + " SELECT ante, cons, " + ", ".join(f"max(confidence) FILTER (WHERE ds = '{d}') AS conf_{d.lower()}" for d in "ABCD") + ", round(max(confidence) FILTER (WHERE ds = 'A') - max(confidence) FILTER (WHERE ds = 'B'), 9) AS diff FROM r GROUP BY ante, cons")
add("udaf_bits", lambda spark, sf_dir: table(spark, sf_dir, "events").groupBy("event_type").agg(udfs.bits_total("event_id").alias("bits")), "SELECT event_type, CAST(sum(bit_count(event_id)) AS BIGINT) AS bits FROM events GROUP BY event_type")


def _udtf(spark: SparkSession, sf_dir: str) -> DataFrame:
    spark.udtf.register("itemset_subsets", udfs.Subsets)
    FAMILIES["intrusion"](spark, sf_dir).createOrReplaceTempView("_udtf_tx")
    return spark.sql("SELECT ds, array_join(s.subset, '|') AS itemset, count(*) AS cnt FROM _udtf_tx, LATERAL itemset_subsets(items, 2) s GROUP BY 1, 2")


add("udtf_subsets", _udtf, counts_sql("intrusion", 2, 0) + " UNION ALL ".join(f"SELECT '{d}' AS ds, itemset, {d} AS cnt FROM c WHERE {d} > 0" for d in "ABCD"))

# ---- sources, scalar functions, joins in time and windows ---------------------------------------------------------

_KEYS = {"region": "r_regionkey", "nation": "n_nationkey", "customer": "c_custkey", "supplier": "s_suppkey", "part": "p_partkey", "orders": "o_orderkey", "lineitem": "l_orderkey", "events": "event_id", "documents": "doc_id", "embeddings": "vec_id", "pages": "page_id", "benchmark": "item_id", "labels": "doc_id", "conversations": "conv_id"}
for _t in TABLES:
    _k = _KEYS[_t]
    add(f"src_parquet_{_t}", lambda spark, sf_dir, t=_t, k=_k: table(spark, sf_dir, t).agg(F.count("*").alias("n"), F.sum(F.col(k).cast("long")).alias("total"), F.min(k).cast("long").alias("low")), f"SELECT count(*) AS n, CAST(sum({_k}) AS BIGINT) AS total, CAST(min({_k}) AS BIGINT) AS low FROM {_t}")


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return windows.as_events(table(spark, sf_dir, "events"))


def _told(df: DataFrame, *names: str) -> DataFrame:
    return df.withColumns({c: F.date_format(c, "yyyy-MM-dd HH:mm:ss") for c in names})


add("fn_string", lambda spark, sf_dir: table(spark, sf_dir, "part").select("p_partkey", F.concat_ws("-", F.lower("p_type"), F.upper("p_name")).alias("a"), F.element_at(F.split("p_name", " "), -1).alias("b"), F.regexp_replace("p_brand", "[^0-9]", "").alias("c"), F.length("p_name").alias("d"), F.substring("p_name", 2, 3).alias("e")), "SELECT p_partkey, concat_ws('-', lower(p_type), upper(p_name)) AS a, string_split(p_name, ' ')[-1] AS b, regexp_replace(p_brand, '[^0-9]', '', 'g') AS c, CAST(length(p_name) AS INTEGER) AS d, substr(p_name, 2, 3) AS e FROM part")
add("fn_date", lambda spark, sf_dir: table(spark, sf_dir, "events").select("event_id", F.hour("ts").alias("h"), F.dayofyear("ts").alias("doy"), F.date_format(F.date_trunc("hour", "ts"), "yyyy-MM-dd HH:mm:ss").alias("hr"), F.dayofweek("ts").alias("dow")), "SELECT event_id, CAST(hour(ts) AS INTEGER) AS h, CAST(dayofyear(ts) AS INTEGER) AS doy, strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M:%S') AS hr, CAST(dayofweek(ts) + 1 AS INTEGER) AS dow FROM events")
add("fn_math", lambda spark, sf_dir: table(spark, sf_dir, "events").select("event_id", F.floor("value").cast("long").alias("f"), F.ceil("value").cast("long").alias("c"), F.round(F.log(F.col("value") + 1), 6).alias("l"), F.round(F.sqrt("value"), 6).alias("s")), "SELECT event_id, CAST(floor(value) AS BIGINT) AS f, CAST(ceil(value) AS BIGINT) AS c, round(ln(value + 1), 6) AS l, round(sqrt(value), 6) AS s FROM events")
add("fn_array", _plain(lambda tx: tx.select("ds", "tid", F.size("items").alias("k"), F.element_at("items", 1).alias("first"), F.array_join(F.array_intersect("items", F.array(F.lit("d=1"), F.lit("d=2"))), "|").alias("both"), F.array_join(F.slice("items", 1, 2), "|").alias("head"), F.size(F.filter("items", lambda x: x.startswith("b="))).alias("brands"), F.aggregate("items", F.lit(0), lambda a, x: a + F.length(x)).alias("chars"))), f"WITH {FAMILY_SQL['plain_basket'].strip()}, j AS (SELECT ds, tid, list(item ORDER BY item) AS i FROM items GROUP BY ds, tid) SELECT ds, CAST(tid AS VARCHAR) AS tid, CAST(len(i) AS INTEGER) AS k, i[1] AS first, array_to_string(list_sort(list_intersect(i, ['d=1', 'd=2'])), '|') AS both, array_to_string(i[1:2], '|') AS head, CAST(len(list_filter(i, lambda x: starts_with(x, 'b='))) AS INTEGER) AS brands, CAST(list_sum(list_transform(i, lambda x: length(x))) AS INTEGER) AS chars FROM j")
add("fn_map", lambda spark, sf_dir: table(spark, sf_dir, "events").groupBy("user_id").pivot("event_type", ["error", "click", "view", "signup", "purchase"]).count().select("user_id", F.create_map(*[x for k in ("click", "view") for x in (F.lit(k), F.coalesce(k, F.lit(0)))]).alias("m")).select("user_id", F.element_at("m", "click").alias("clicks"), F.array_join(F.array_sort(F.map_keys("m")), ",").alias("ks")), "SELECT user_id, count(*) FILTER (WHERE event_type = 'click') AS clicks, 'click,view' AS ks FROM events GROUP BY user_id")
add("fn_json", lambda spark, sf_dir: table(spark, sf_dir, "events").select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k")), "SELECT event_id, CAST(json_extract(props, '$.k') AS INTEGER) AS k FROM events")
add(
    "asof_event",
    lambda spark, sf_dir: relational.asof(_events(spark, sf_dir), F.col("event_type") == "purchase", F.col("event_type") == "click", "user_id", "ts").select("event_id", "user_id", F.col("prev.id").alias("click_id")),
    "SELECT event_id, user_id, last_value(CASE WHEN event_type = 'click' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS click_id FROM events QUALIFY event_type = 'purchase'",
)
add(
    "range_event",
    lambda spark, sf_dir: relational.range_join(table(spark, sf_dir, "events").select("event_id"), table(spark, sf_dir, "nation").select("n_nationkey", (F.col("n_nationkey") * 37).cast("long").alias("s"), (F.col("n_nationkey") * 41 + 30).cast("long").alias("e")), "event_id", "s", "e", 64).select("event_id", "n_nationkey"),
    "SELECT event_id, n_nationkey FROM events JOIN nation ON event_id >= n_nationkey * 37 AND event_id < n_nationkey * 41 + 30",
)
add("win_tumbling", lambda spark, sf_dir: _told(windows.item_windows(_events(spark, sf_dir)), "start", "end"), "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, strftime(date_trunc('day', ts) + INTERVAL 1 DAY, '%Y-%m-%d %H:%M:%S') AS \"end\", event_type, count(*) AS cnt FROM events GROUP BY ALL")
add(
    "win_sliding",
    lambda spark, sf_dir: _told(windows.item_windows(_events(spark, sf_dir), slide="6 hours"), "start", "end"),
    "WITH s AS (SELECT event_type, time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '1970-01-01') - INTERVAL 6 HOUR * unnest([0, 1, 2, 3]) AS st FROM events) SELECT strftime(st, '%Y-%m-%d %H:%M:%S') AS start, strftime(st + INTERVAL 1 DAY, '%Y-%m-%d %H:%M:%S') AS \"end\", event_type, count(*) AS cnt FROM s GROUP BY ALL",
)
add(
    "win_session",
    lambda spark, sf_dir: _told(windows.sessions(_events(spark, sf_dir)), "start", "end"),
    "WITH a AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w <= INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), b AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS g FROM a) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, strftime(max(ts) + INTERVAL 30 MINUTE, '%Y-%m-%d %H:%M:%S') AS \"end\", count(*) AS cnt FROM b GROUP BY user_id, g",
)


def _moving(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Moving item supports: the last three rows and the last seven days."""
    days = table(spark, sf_dir, "events").groupBy("event_type", F.dayofyear("ts").alias("day")).agg(F.count("*").alias("cnt"))
    w = Window.partitionBy("event_type").orderBy("day")
    return days.select("event_type", "day", "cnt", F.sum("cnt").over(w.rowsBetween(-2, 0)).alias("rows3"), F.sum("cnt").over(w.rangeBetween(-6, 0)).alias("days7"))


add("moving_support", _moving, "WITH d AS (SELECT event_type, CAST(dayofyear(ts) AS INTEGER) AS day, count(*) AS cnt FROM events GROUP BY ALL) SELECT event_type, day, cnt, CAST(sum(cnt) OVER (PARTITION BY event_type ORDER BY day ROWS 2 PRECEDING) AS BIGINT) AS rows3, CAST(sum(cnt) OVER (PARTITION BY event_type ORDER BY day RANGE 6 PRECEDING) AS BIGINT) AS days7 FROM d")

add(
    "sequences",
    lambda spark, sf_dir: relational.sequences(table(spark, sf_dir, "events"), "user_id", ["ts", "event_id"], "event_type", 0.05, 2),
    """WITH e AS (SELECT user_id, event_type, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS p FROM events), n AS (SELECT count(DISTINCT user_id) AS n FROM e),
f AS (SELECT event_type AS pattern, 1 AS len, count(DISTINCT user_id) AS freq FROM e GROUP BY 1
 UNION ALL SELECT a.event_type || '>' || b.event_type, 2, count(DISTINCT user_id) FROM (SELECT user_id, event_type, min(p) AS p FROM e GROUP BY ALL) a JOIN (SELECT user_id, event_type, max(p) AS p FROM e GROUP BY ALL) b USING (user_id) WHERE a.p < b.p GROUP BY 1)
SELECT pattern, len, freq FROM f, n WHERE freq >= ceil(0.05 * n)""",
)

# ---- plans and measures -------------------------------------------------------------------------------------------


def record_items(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``ds, item, cnt, n`` of the event records: what plans are laid over."""
    return relational.item_support(FAMILIES["intrusion"](spark, sf_dir))


_RECORDS = f"WITH {FAMILY_SQL['intrusion'].strip()}, n AS (SELECT ds, count(*) AS n FROM tx GROUP BY ds), s AS (SELECT ds, item, count(*) AS cnt FROM items GROUP BY ds, item), u AS (SELECT ds, item, cnt, n FROM s JOIN n USING (ds))"


def laid_over(spark: SparkSession, sf_dir: str, rows: list[tuple], schema: str) -> DataFrame:
    """Cells ``ds, alpha`` (and, if there, ``sign``) of a plan with ``n``, the dataset's transactions, and ``items``, how many of its items meet the cell's level."""
    cells = spark.createDataFrame(rows, schema)
    met = F.col("cnt") >= F.col("alpha").cast("decimal(9,2)") * F.col("n")
    met = F.when(F.col("sign") == "<", ~met).otherwise(met) if "sign" in cells.columns else met
    return F.broadcast(cells).join(record_items(spark, sf_dir), "ds", "left").groupBy(*cells.columns).agg(F.max("n").alias("n"), F.count_if(met).alias("items"))


def _laid_sql(rows: list[tuple], *names: str) -> str:
    met = "cnt >= CAST(alpha AS DECIMAL(9, 2)) * n"
    met = f"CASE WHEN sign = '<' THEN NOT ({met}) ELSE {met} END" if "sign" in names else met
    return _RECORDS + f" SELECT {', '.join('g.' + x for x in names)}, max(n) AS n, count(*) FILTER (WHERE {met}) AS items FROM (VALUES " + ", ".join(str(r) for r in rows) + f") AS g({', '.join(names)}) LEFT JOIN u USING (ds) GROUP BY {', '.join('g.' + x for x in names)}"


def _grid(name: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        _, grid = compile_query(parse_query(workload(name, "0.10", "0.05")))
        rows = [(d, j + 1, f"{float(c[d]):.2f}") for j, c in enumerate(grid.columns) for d in grid.rows if d in c]
        return laid_over(spark, sf_dir, rows, "ds string, col int, alpha string")

    return run


def _values(rows: list[tuple]) -> str:
    return _laid_sql(rows, "ds", "col", "alpha")


add("grid_w1", _grid("w1"), _values([("A", 1, "0.10"), ("B", 1, "0.10"), ("C", 1, "0.05"), ("D", 1, "0.05")]))
add("grid_w2", _grid("w2"), _values([("A", 1, "0.10"), ("A", 2, "0.10"), ("B", 2, "0.05"), ("B", 3, "0.10"), ("A", 3, "0.00")]))
#: The grid of the negation example: dataset, column, level.
_NEG = [("A", 1, "0.10"), ("A", 2, "0.10"), ("A", 4, "0.05"), ("B", 1, "0.10"), ("B", 2, "0.10"), ("B", 5, "0.05"), ("C", 1, "0.00"), ("C", 2, "0.00"), ("C", 3, "0.10"), ("C", 4, "0.10"), ("C", 5, "0.10"), ("D", 2, "0.05"), ("D", 3, "0.10"), ("D", 4, "0.10"), ("D", 5, "0.10")]
add("grid_neg", _grid("neg"), _values(_NEG))


def _explain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The plan as text, and after it what each dataset of the records holds: transactions and items at the two levels."""
    rows = laid_over(spark, sf_dir, [(d, a) for d in "ABCD" for a in ("0.10", "0.05")], "ds string, alpha string").orderBy("ds", F.desc("alpha")).collect()  # eight rows
    lines = explain(workload("w3", "0.10", "0.05")).split("\n") + ["data"] + [f"{r['ds']}: {r['n']} transactions, {r['items']} items>={float(r['alpha']):g}" for r in rows]
    return spark.createDataFrame(list(enumerate(lines)), "line int, text string")


add("explain_plan", _explain)


def _calls(spark: SparkSession, sf_dir: str) -> DataFrame:
    from crossfreq.plans.strategies import make_plan

    out = []
    for w in ("w1", "w2", "w3", "w4", "w5", "w6", "lang", "demo"):
        q = parse_query(workload(w, "0.10", "0.05"))
        clauses, grid = compile_query(q)
        same = equivalents(grid, clauses, q.exact)
        for s in STRATEGIES:
            out.append({"workload": w, "strategy": s, "equivalent_to": same[s] or "", **make_plan(grid, s, clauses, q.exact).counts()})
    # calls without bounds start from every item of the vocabulary
    vocab = record_items(spark, sf_dir).where(reaches_low()).agg(F.count_distinct("item").alias("_v"))
    return metrics.report(spark, out).crossJoin(F.broadcast(vocab)).withColumn("first", (F.col("solo") + F.col("joint")) * F.col("_v")).drop("_v")


def reaches_low() -> Column:
    return F.col("cnt") * LOW.denominator >= F.col("n") * LOW.numerator


#: Calls of each strategy (solo, bounded, joint, count) by the published rules, and the first earlier strategy that does the same work (for w1, w5 and
#: demo as the planner has it: bounds differ between the two bounded plans, and no two calls of demo reach the same columns).
CALLS = {
    "w1": [(4, 0, 0, 0, ""), (4, 0, 0, 0, "naive"), (1, 3, 0, 0, ""), (1, 3, 0, 0, ""), (0, 0, 1, 0, "")],
    "w2": [(3, 0, 0, 1, ""), (2, 0, 0, 1, ""), (2, 1, 0, 1, ""), (2, 1, 0, 1, "bounded_rowwise"), (2, 1, 0, 1, "bounded_rowwise")],
    "w3": [(8, 0, 0, 1, ""), (4, 0, 0, 1, ""), (2, 3, 0, 1, ""), (2, 5, 0, 1, ""), (0, 3, 2, 1, "")],
    "w4": [(4, 0, 0, 1, ""), (3, 0, 0, 1, ""), (3, 0, 0, 1, "dedup"), (3, 0, 0, 1, "dedup"), (3, 0, 0, 1, "dedup")],
    "w5": [(4, 0, 0, 1, ""), (3, 0, 0, 1, ""), (1, 2, 0, 1, ""), (1, 2, 0, 1, ""), (0, 0, 1, 1, "")],
    "w6": [(7, 0, 0, 1, ""), (3, 0, 0, 1, ""), (3, 3, 0, 1, ""), (3, 3, 0, 1, "bounded_rowwise"), (3, 3, 0, 1, "bounded_rowwise")],
    "lang": [(7, 0, 0, 0, ""), (4, 0, 0, 0, ""), (2, 3, 0, 0, ""), (2, 5, 0, 0, ""), (0, 3, 2, 0, "")],
    "demo": [(3, 0, 0, 0, ""), (3, 0, 0, 0, "naive"), (1, 2, 0, 0, ""), (1, 2, 0, 0, "bounded_rowwise"), (1, 2, 0, 0, "bounded_rowwise")],
}
add("calls", _calls, _RECORDS + f", v AS (SELECT count(DISTINCT item) AS v FROM u WHERE cnt * {LOW.denominator} >= n * {LOW.numerator}) SELECT g.*, (solo + joint) * v AS first FROM v, (VALUES " + ", ".join(str((w, s, same, *n)) for w, rows in CALLS.items() for s, (*n, same) in zip(STRATEGIES, rows, strict=True)) + ") AS g(workload, strategy, equivalent_to, solo, bounded, joint, count)")


def _painting(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The grid of the negation example after a solo call, a bounded call and a joint call."""
    _, grid = compile_query(parse_query(workload("neg", "0.10", "0.05")))
    grid.paint_solo("A", LOW)
    grid.paint_bounded("B", HIGH, [j for j, c in enumerate(grid.columns) if c.get("A") == HIGH])
    grid.paint_joint({"C": HIGH, "D": HIGH})
    rows = [(d, j + 1, f"{float(c[d]):.2f}", (d, j) in grid.painted) for j, c in enumerate(grid.columns) for d in grid.rows if d in c]
    return laid_over(spark, sf_dir, rows, "ds string, col int, alpha string, painted boolean")


_PAINTED = {"A": (1, 2, 4), "B": (1, 2), "C": (3, 4, 5), "D": (3, 4, 5)}
add("grid_painting", _painting, _laid_sql([(d, j, a, j in _PAINTED[d]) for d, j, a in _NEG], "ds", "col", "alpha", "painted"))


def _rewrite(step: int) -> Query:
    """The clauses of the negation example after the first rewrite (counts), and the columns after the second (negatives)."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        q = parse_query(workload("neg", "0.10", "0.05"))
        clauses = rewrite_counts(to_dnf(q.cond), q.exact)
        parts = [{(d, ">="): a for d, a in c.pos.items()} | {(d, "<"): a for d, a in c.neg.items()} for c in clauses] if step == 1 else [{(d, ">="): a for d, a in c.items()} for c in rewrite_negatives(clauses)]
        return laid_over(spark, sf_dir, [(i + 1, d, sign, f"{float(a):.2f}") for i, p in enumerate(parts) for (d, sign), a in p.items()], "part int, ds string, sign string, alpha string")

    return run


_REWRITTEN = {
    1: {1: "A>=0.10 B>=0.10 C>=0.00 D<0.05", 2: "C>=0.10 D>=0.10 A<0.05 B<0.05"},
    2: {1: "A>=0.10 B>=0.10 C>=0.00", 2: "A>=0.10 B>=0.10 C>=0.00 D>=0.05", 3: "C>=0.10 D>=0.10", 4: "A>=0.05 C>=0.10 D>=0.10", 5: "B>=0.05 C>=0.10 D>=0.10"},
}
for _step, _parts in _REWRITTEN.items():
    add(f"rewrite{_step}", _rewrite(_step), _laid_sql([(i, t[0], t[1:-4], t[-4:]) for i, p in _parts.items() for t in p.split()], "part", "ds", "sign", "alpha"))


def _asked(where: str) -> str:
    return f"SELECT F.I FROM Frequency(I, A, B) F WHERE {where}"


def _admissible(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Which conditions may be asked: each clause needs a positive term above 0. ``items``: items of the records that meet those that may (null: it may not)."""
    support = cut(record_items(spark, sf_dir).where(F.col("ds").isin("A", "B")))  # a row for each dataset and item
    sizes = {"A": 0, "B": 0} | {r["ds"]: r["n"] for r in support.groupBy("ds").agg(F.max("n").alias("n")).collect()}
    view, out = support.groupBy("item").pivot("ds", ["A", "B"]).agg(F.max("cnt")).na.fill(0), None
    for where in ADMISSIBLE:
        query = parse_query(_asked(where))
        try:
            compile_query(query)
            items = algebra.residual_filter(view, query.cond, sizes).agg(F.count("*").alias("items"))
        except InadmissibleQuery:
            items = spark.range(1).select(F.lit(None).cast("long").alias("items"))
        row = items.select(F.lit(where).alias("cond"), F.col("items").isNotNull().alias("ok"), "items")
        out = row if out is None else out.unionByName(row)
    return out


ADMISSIBLE = {"F.A >= 0.1": True, "F.A < 0.1": False, "F.A >= 0.1 OR F.B < 0.2": False, "F.A >= 0 AND F.B < 0.2": False, "NOT (F.A < 0.1 OR F.B >= 0.2)": True, "F.A >= 0.1 AND (F.B < 0.2 OR F.B >= 0.3)": True}
_VIEW = ", w AS (SELECT item, " + ", ".join(f"coalesce(max(cnt) FILTER (WHERE ds = '{d}'), 0) AS {d}, (SELECT n FROM n WHERE ds = '{d}') AS n{d}" for d in "AB") + " FROM u WHERE ds IN ('A', 'B') GROUP BY item)"
add("admissible", _admissible, _RECORDS + _VIEW + " UNION ALL ".join(f" SELECT '{x}' AS cond, {str(ok).upper()} AS ok, " + (f"count(*) FILTER (WHERE {condition_sql(parse_query(_asked(x)).cond)}) AS items FROM w" if ok else "CAST(NULL AS BIGINT) AS items") for x, ok in ADMISSIBLE.items()))

#: The worked example: transactions of its two datasets, and what they give at 0.5 in the first and 0.4 in the second.
TOY = {"A": ["125", "24", "125", "134", "234", "134", "12", "12345"], "B": ["1245", "235", "125", "123", "13", "34"]}
TOY_SOLO = {"A": {"1": 6, "2": 6, "3": 4, "4": 5, "1|2": 4, "3|4": 4}, "B": {"1": 4, "2": 4, "3": 4, "5": 3, "1|2": 3, "2|5": 3}}


def _toy(build) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        data = encode.prepare(from_rows(spark, TOY), level("0.125"), ["A", "B"])
        views = [as_view(data, mining.mine_solo(data, d, level(a)), d).drop("len") for d, a in (("A", "0.5"), ("B", "0.4"))]
        encode.release(data)
        return build(*views)

    return run


def _toy_sql(keys: list[str]) -> str:
    cell = lambda d, k: TOY_SOLO[d].get(k, "NULL")
    return "SELECT itemset, CAST(A AS BIGINT) AS A, CAST(B AS BIGINT) AS B FROM (VALUES " + ", ".join(f"('{k}', {cell('A', k)}, {cell('B', k)})" for k in keys) + ") AS g(itemset, A, B)"


for _d in "AB":
    add(f"toy_solo_{_d}", _toy(lambda a, b, d=_d: a if d == "A" else b), f"SELECT * FROM (VALUES {', '.join(map(str, TOY_SOLO[_d].items()))}) AS g(itemset, {_d})")
add("toy_meet", _toy(algebra.meet), _toy_sql([k for k in TOY_SOLO["A"] if k in TOY_SOLO["B"]]))
add("toy_blend", _toy(algebra.blend), _toy_sql(sorted({*TOY_SOLO["A"], *TOY_SOLO["B"]})))



def _waste(names: tuple[str, ...], family: str = "basket", max_len: int | None = None) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        data, out = data_of(spark, sf_dir, family), []
        data.memo = {}  # the measures are of what the plans ask for; a count that several of them ask for is the same
        for w in names:
            q = parse_query(workload(w, "0.10", "0.05"))
            for s in STRATEGIES:
                a = run_query(data, q, s, max_len)
                out.append({"workload": w, "strategy": s, **metrics.waste(a), "separate": metrics.separate_sets(a), **metrics.plan_stats(a), **{k: float(v) for k, v in metrics.plan_space(a).items()}})
        encode.release(data)
        return metrics.report(spark, out)

    return run


def _sampled(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Answer of a plan chosen by a sample of the data in place of the levels."""
    q = parse_query(workload("w3", "0.10", "0.05"))
    return on_data(lambda data: run_query(data, q, "bounded_rowwise", cost=SampledCost(data)).frame(), spark, sf_dir)


add("w3_sampled_cost", _sampled, SQL["w3_basket_joint_first"])


def _jobs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What each strategy costs in jobs, stages, tasks, passes, bytes read, shuffled and spilled, with shared and with separate passes."""
    q, out = parse_query(workload("w3", "0.10", "0.05")), []

    def measured(data: mining.Prepared) -> DataFrame:
        data.tx.count()
        for s in STRATEGIES:
            for share in (False, True):
                got: list = []
                stats = metrics.job_stats(spark, f"jobs-{s}-{share}", lambda s=s, share=share, got=got: got.append(run_query(data, q, s, share=share)))
                out.append({"strategy": s, "shared": int(share), **stats, "passes": got[0].trace.passes})
        return metrics.report(spark, out)

    return on_data(measured, spark, sf_dir)


add("jobs_w3", _jobs)


def _lengths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Candidates and frequent sets of each call by length, for each strategy of the contrast workload."""
    q, out = parse_query(workload("w3", "0.10", "0.05")), []

    def measured(data: mining.Prepared) -> DataFrame:
        for s in STRATEGIES:
            for number, call, k, n, m in run_query(data, q, s).trace.lengths:
                out.append({"strategy": s, "number": number, "call": call.text(), "len": k, "candidates": n, "frequent": m})
        return metrics.report(spark, out)

    return on_data(measured, spark, sf_dir)


add("lengths_w3", _lengths)


def _solo_lengths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Frequent sets by length of the contrast workload's separate calls: what the baseline gives out."""
    return _lengths(spark, sf_dir).where("strategy = 'naive' AND call LIKE 'solo%'").groupBy("call", "len").agg(F.max("frequent").alias("frequent")).where("frequent > 0")


add("lengths_solo", _solo_lengths, COUNTS + " UNION ALL ".join(f"SELECT 'solo {d}>={float(a):g}' AS call, len, count(*) AS frequent FROM c WHERE {reach(d, a)} GROUP BY len" for d in "ABCD" for a in (HIGH, LOW)))


def _demo_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sizes behind the push-down demo: what a separate call on B or C counts for nothing."""
    q = parse_query(workload("demo", "0.10", "0.05"))
    return on_data(lambda data: (lambda a: metrics.report(spark, [{"ds": d, **metrics.demo_sets(a, "A", d)} for d in "BC"]))(run_query(data, q, "dedup")), spark, sf_dir)


_DEMO = "SELECT '{d}' AS ds, count(*) FILTER (WHERE {b}) AS in_b, count(*) FILTER (WHERE {a} AND {b}) AS in_both, count(*) FILTER (WHERE {b} AND NOT {a}) AS b_only FROM c"
add("demo_sizes", _demo_sizes, COUNTS + " UNION ALL ".join(_DEMO.format(d=d, a=reach("A", HIGH), b=reach(d, HIGH)) for d in "BC"))


def scale(spark: SparkSession, sf_dir: str, parts: tuple[int, ...] = (8, 4, 2, 1), name: str = "w3") -> DataFrame:
    """Work against the number of transactions: an eighth, a quarter, half and all of them, by a hash of the transaction."""
    q, out = parse_query(workload(name, "0.10", "0.05")), []
    tx = cut(FAMILIES["basket"](spark, sf_dir))  # joined once for all parts
    for part in parts:
        data = encode.prepare(tx.where(F.pmod(F.xxhash64("tid"), F.lit(part)) == 0), least_level(q), list("ABCD"))
        for s in STRATEGIES:
            a = run_query(data, q, s)
            out.append({"part": f"1/{part}", "transactions": sum(data.sizes.values()), "strategy": s, "rows": len(a.itemsets()), "counted": metrics.waste(a)["counted"], "passes": a.trace.passes, "seconds": round(a.trace.seconds, 3)})
        encode.release(data)
    return metrics.report(spark, out)


add("sweep_scale", scale)
add("waste_contrast", _waste(("w1", "w3", "w5")))
add("waste_unions", _waste(("w2", "w4", "w6")))
add("waste_lang", _waste(("lang", "demo")))


def sweep(spark: SparkSession, sf_dir: str, strengths: tuple[int, ...] = (0, 25, 50, 75, 95), name: str = "w3") -> DataFrame:
    """Selectivity against gain: stronger perturbation, fewer shared sets, more saved by bounding and joining."""
    out = []
    q = parse_query(workload(name, "0.10", "0.05"))
    lines = cut(basket_lines(spark, sf_dir))  # joined once for all strengths
    for strength in strengths:
        data = encode.prepare(as_baskets(lines, strength=strength), least_level(q), list("ABCD"))
        data.memo = {}
        counted, row = {}, {"strength": strength}
        for s in ("dedup", "bounded_rowwise", "joint_first"):
            a = run_query(data, q, s)
            counted[s], row["rows"] = metrics.waste(a)["counted"], len(a.itemsets())
            if s == "dedup":
                row["separate"] = metrics.separate_sets(a)
        row["ratio"] = float(metrics.intersection_ratio(row["separate"], row["rows"]) or 0.0)
        row |= {f"gain_{s}": round(counted["dedup"] / max(1, counted[s]), 6) for s in ("bounded_rowwise", "joint_first")}
        encode.release(data)
        out.append(row)
    return metrics.report(spark, out)


add("sweep_selectivity", sweep)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What is frequent in two regions and rare in the other two, or the other way round."""
    return mine_sql(spark, FAMILIES["basket"](spark, sf_dir), workload("w3", "0.10", "0.05"), "joint_first")
