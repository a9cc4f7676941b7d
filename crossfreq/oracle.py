"""DuckDB SQL that answers the registered queries by counting every itemset: the check of the engine."""

from __future__ import annotations

from fractions import Fraction

from crossfreq.plans.conditions import And, AtLeast, Below, Condition, MineQuery, Not, to_dnf
from crossfreq.plans.parser import parse_query
from crossfreq.sources.itemize import ORDERED

LINES = """
l AS (SELECT CASE r_name WHEN 'AMERICA' THEN 'A' WHEN 'ASIA' THEN 'B' WHEN 'EUROPE' THEN 'C' ELSE 'D' END AS ds,
  CASE r_name WHEN 'AMERICA' THEN 0 WHEN 'ASIA' THEN 1 WHEN 'EUROPE' THEN 2 ELSE 3 END AS r,
  (l_orderkey * 7919 + l_linenumber * 104729 + l_partkey * 31) % 100 AS h, *
 FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey
 JOIN region ON n_regionkey = r_regionkey JOIN part ON l_partkey = p_partkey WHERE r_name IN ('AMERICA', 'ASIA', 'EUROPE', 'AFRICA'))"""

BASKET = (
    LINES
    + """,
b AS (SELECT ds, l_orderkey AS tid, r, h, p_type, CAST(substr(p_brand, 7) AS INTEGER) AS br, l_partkey % 8 AS de FROM l),
f AS (SELECT ds, tid, unnest(['b=' || {brand}, 't=' || p_type, 'd=' || {dept}]) AS item FROM b),
tx AS (SELECT DISTINCT ds, tid FROM f), items AS (SELECT DISTINCT ds, tid, item FROM f)"""
)

FAMILY_SQL = {
    "basket": BASKET.format(
        brand="CASE WHEN r < 2 AND br BETWEEN 1 AND 6 AND h < 80 THEN br + 6 WHEN r >= 2 AND br BETWEEN 7 AND 12 AND h < 80 THEN br - 6 WHEN r = 3 AND br BETWEEN 13 AND 15 AND h < 90 THEN br + 3 ELSE br END",
        dept="CASE WHEN h % 50 < 42 THEN de - de % 4 + r ELSE de END",
    ),
    "plain_basket": BASKET.format(brand="br", dept="de"),
    "wide": LINES
    + """,
o AS (SELECT ds, r, l_orderkey AS tid, ((l_orderkey % 2147483647 * 48271 % 2147483647) * (l_orderkey % 2147483647 * 48271 % 2147483647) % 2147483647) % 30 AS q FROM l GROUP BY ds, r, l_orderkey),
w AS (SELECT *, CASE WHEN q = 0 THEN 124 WHEN q = 1 AND r < 3 THEN 125 WHEN q BETWEEN 2 AND 3 THEN 118 + r // 2 * 2 + q ELSE r * 30 + q END AS p FROM o),
u AS (SELECT *, ((tid % 2147483647 * 16 + i) % 2147483647 * 48271) % 2147483647 AS y FROM (SELECT *, unnest(range(8 + 2 * (p % 2))) AS i FROM w)),
f AS (SELECT ds, l_orderkey AS tid, 'p=' || l_partkey % 2000 AS item FROM l UNION ALL SELECT ds, tid, 'p=' || (p * 14 + i) FROM u WHERE (y * y % 2147483647) % 100 >= 12 + 6 * (r % 2)),
tx AS (SELECT DISTINCT ds, tid FROM f), items AS (SELECT DISTINCT ds, tid, item FROM f)""",
    "census": LINES
    + """,
b AS (SELECT *, concat_ws('-', l_orderkey, l_linenumber, l_partkey, l_suppkey, CAST(l_quantity AS BIGINT)) AS tid, CAST(floor((l_quantity - 1) / 10) AS INTEGER) AS q0,
  CAST(floor(round(l_tax * 100) / 3) AS INTEGER) AS t0, CAST(floor((p_size - 1) / 10) AS INTEGER) AS s0 FROM l),
f AS (SELECT ds, tid, unnest(['rf=' || l_returnflag, 'ls=' || l_linestatus,
  'q=' || CASE WHEN r < 2 AND q0 = 0 AND h < 75 THEN 1 WHEN r >= 2 AND q0 = 1 AND h < 75 THEN 0 ELSE q0 END,
  'di=' || CAST(floor(round(l_discount * 100) / 4) AS INTEGER), 'ta=' || CASE WHEN r = 3 AND t0 = 0 AND h < 85 THEN 1 ELSE t0 END, 'yr=' || year(l_shipdate),
  'seg=' || c_mktsegment, 'pri=' || o_orderpriority, 'st=' || o_orderstatus, 'pt=' || p_type, 'sz=' || CASE WHEN h < 85 AND s0 <> 4 THEN r ELSE s0 END,
  'ab=' || CASE WHEN c_acctbal < 0 THEN 'neg' WHEN c_acctbal < 5000 THEN 'lo' ELSE 'hi' END]) AS item FROM b),
tx AS (SELECT DISTINCT ds, tid FROM f), items AS (SELECT DISTINCT ds, tid, item FROM f)""",
    "intrusion": """
b AS (SELECT CASE event_type WHEN 'error' THEN 'A' WHEN 'click' THEN 'B' WHEN 'view' THEN 'C' ELSE 'D' END AS ds, CASE event_type WHEN 'error' THEN 0 WHEN 'click' THEN 1 WHEN 'view' THEN 2 ELSE 3 END AS r,
  (event_id * 7919 + user_id * 104729) % 100 AS h, event_id AS tid, CAST(json_extract(props, '$.k') AS INTEGER) AS k, * FROM events WHERE event_type IN ('error', 'click', 'view', 'purchase')),
f AS (SELECT ds, tid, unnest(['hq=' || CASE WHEN h < 70 THEN r ELSE CAST(floor(hour(ts) / 6) AS INTEGER) END, 'we=' || CASE WHEN dayofweek(ts) IN (0, 6) THEN 'y' ELSE 'n' END, 'ub=' || user_id % 5,
  'v=' || CASE WHEN r = 3 AND h < 80 THEN 3 WHEN r < 3 AND h % 50 < 30 THEN 0 WHEN value < 10 THEN 0 WHEN value < 30 THEN 1 WHEN value < 80 THEN 2 ELSE 3 END,
  'kb=' || CAST(floor(k / 25) AS INTEGER), 'kp=' || k % 2, 'land=' || CASE WHEN (r < 3 AND h < 90) OR (r = 3 AND h < 20) THEN 1 ELSE 0 END, 'flag=' || CASE WHEN r = 3 AND h % 10 < 7 THEN 'SF' ELSE 'S0' END, 'svc=' || CASE WHEN h < 88 THEN r ELSE 9 END]) AS item FROM b),
tx AS (SELECT DISTINCT ds, tid FROM f), items AS (SELECT DISTINCT ds, tid, item FROM f)""",
    "doc": """
b AS (SELECT CASE lang WHEN 'de' THEN 'A' WHEN 'en' THEN 'B' WHEN 'es' THEN 'C' ELSE 'D' END AS ds, doc_id AS tid, text FROM documents WHERE lang IN ('de', 'en', 'es', 'fr')),
tx AS (SELECT ds, tid FROM b), items AS (SELECT DISTINCT ds, tid, unnest(regexp_extract_all(lower(coalesce(text, '')), '\\p{{L}}{{2,}}')) AS item FROM b)""".replace("{{", "{").replace("}}", "}"),
    "quality": """
b AS (SELECT CASE WHEN quality = 1 AND toxic = 0 THEN 'A' WHEN quality = 1 THEN 'B' WHEN toxic = 0 THEN 'C' ELSE 'D' END AS ds, doc_id AS tid, text FROM documents JOIN labels USING (doc_id)),
tx AS (SELECT ds, tid FROM b), items AS (SELECT DISTINCT ds, tid, unnest(regexp_extract_all(lower(coalesce(text, '')), '\\p{L}{2,}')) AS item FROM b)""",
    "conv": """
b AS (SELECT CASE role WHEN 'user' THEN 'A' WHEN 'assistant' THEN 'B' ELSE 'C' END AS ds, conv_id || '-' || turn AS tid, text FROM conversations WHERE role IN ('user', 'assistant', 'system')),
tx AS (SELECT DISTINCT ds, tid FROM b), items AS (SELECT DISTINCT ds, tid, unnest(regexp_extract_all(lower(coalesce(text, '')), '\\p{L}{2,}')) AS item FROM b)""",
    "page": """
tx AS (SELECT 'A' AS ds, page_id AS tid FROM pages), items AS (SELECT DISTINCT 'A' AS ds, page_id AS tid, unnest(regexp_extract_all(coalesce(html, ''), '<([a-z][a-z0-9]*)', 1)) AS item FROM pages)""",
    "vector": """
b AS (SELECT CASE WHEN label < 3 THEN 'A' WHEN label < 6 THEN 'B' WHEN label < 8 THEN 'C' ELSE 'D' END AS ds, vec_id AS tid, embedding FROM embeddings),
e AS (SELECT ds, tid, i, embedding[i + 1] AS x FROM b, (SELECT unnest(range(64)) AS i)),
tx AS (SELECT ds, tid FROM b), items AS (SELECT ds, tid, i || CASE WHEN x > 0.1 THEN '+' ELSE '-' END AS item FROM e WHERE x > 0.1 OR x < -0.1)""",
    "session": """
b AS (SELECT user_id % 4 AS r, user_id || '-' || CAST(floor((day(ts) - 1) / 3) AS INTEGER) AS tid, (event_id * 7919 + user_id * 104729) % 100 AS h, * FROM events),
items AS (SELECT substr('ABCD', CAST(r AS INTEGER) + 1, 1) AS ds, tid, row_number() OVER (PARTITION BY tid ORDER BY ts, event_id) AS p,
  CASE WHEN r < 2 AND event_type = 'view' AND h < 70 THEN 'click' WHEN r >= 2 AND event_type = 'click' AND h < 70 THEN 'view' WHEN r = 3 AND event_type = 'signup' AND h < 90 THEN 'error'
  WHEN event_type = 'purchase' AND h % 50 < 42 THEN 'buy' || r ELSE event_type END AS item FROM b),
tx AS (SELECT DISTINCT ds, tid FROM items)""",
    "userday": """
b AS (SELECT user_id || '-' || CAST(ts AS DATE) AS tid, unnest(['h=' || hour(ts), 'kb=' || CAST(floor(CAST(json_extract(props, '$.k') AS INTEGER) / 25) AS INTEGER)]) AS item FROM events),
tx AS (SELECT DISTINCT 'A' AS ds, tid FROM b), items AS (SELECT DISTINCT 'A' AS ds, tid, item FROM b)""",
}


def ratio(alpha: str | Fraction) -> tuple[int, int]:
    a = Fraction(alpha)
    return a.numerator, a.denominator


def reach(ds: str, alpha: str | Fraction) -> str:
    """SQL: the count of ``ds`` reaches the level."""
    num, den = ratio(alpha)
    return "TRUE" if num == 0 else f"(coalesce(n{ds}, 0) > 0 AND {ds} * {den} >= {num} * coalesce(n{ds}, 0))"


def counts_sql(family: str, max_len: int | None, least: str | Fraction, datasets: str = "ABCD") -> str:
    """``WITH ... c``: every itemset up to ``max_len`` of items that reach ``least`` somewhere, with counts and sizes by dataset.

    Without ``max_len``: every itemset of any length whose leading parts all reach ``least`` somewhere, grown item by item.
    """
    num, den = ratio(least)
    sums = ", ".join(f"count(*) FILTER (WHERE ds = '{d}') AS {d}" for d in datasets)
    lengths = [f"SELECT i1.item AS itemset, 1 AS len, {sums.replace('ds =', 'i1.ds =')} FROM t i1 GROUP BY i1.item"]
    for k in range(2, (max_len or 1) + 1):
        joins = " ".join(f"JOIN t i{j} ON i{j}.ds = i1.ds AND i{j}.tid = i1.tid AND i{j}.item > i{j - 1}.item" for j in range(2, k + 1))
        names = ", ".join(f"i{j}.item" for j in range(1, k + 1))
        text = " || '|' || ".join(f"i{j}.item" for j in range(1, k + 1))
        lengths.append(f"SELECT {text} AS itemset, {k} AS len, {sums.replace('ds =', 'i1.ds =')} FROM t i1 {joins} GROUP BY {names}")
    sizes = ", ".join(f"max(n) FILTER (WHERE ds = '{d}') AS n{d}" for d in datasets)
    if max_len is None:
        return f"""WITH RECURSIVE {FAMILY_SQL[family].strip()},
n AS (SELECT ds, count(*) AS n FROM tx GROUP BY ds), z AS (SELECT {sizes} FROM n),
k AS (SELECT DISTINCT item FROM (SELECT items.ds, item, count(*) AS cnt FROM items GROUP BY items.ds, item) JOIN n USING (ds) WHERE cnt * {den} >= {num} * n),
t AS MATERIALIZED (SELECT ds, tid, item, n FROM items JOIN n USING (ds) WHERE item IN (SELECT item FROM k)),
g AS (SELECT ds, tid, item AS itemset, item AS last, 1 AS len FROM t
 UNION ALL SELECT ds, tid, itemset, last, len FROM (SELECT *, max(CASE WHEN cnt * {den} >= {num} * n THEN 1 ELSE 0 END) OVER (PARTITION BY itemset) AS ok
  FROM (SELECT g.ds, g.tid, g.itemset || '|' || t.item AS itemset, t.item AS last, g.len + 1 AS len, t.n, count(*) OVER (PARTITION BY g.itemset, t.item, g.ds) AS cnt
   FROM g JOIN t ON t.ds = g.ds AND t.tid = g.tid AND t.item > g.last)) WHERE ok = 1),
c AS MATERIALIZED (SELECT * FROM (SELECT itemset, len, {sums} FROM g GROUP BY itemset, len) CROSS JOIN z)
"""
    return f"""WITH {FAMILY_SQL[family].strip()},
n AS (SELECT ds, count(*) AS n FROM tx GROUP BY ds), z AS (SELECT {sizes} FROM n),
k AS (SELECT DISTINCT item FROM (SELECT items.ds, item, count(*) AS cnt FROM items GROUP BY items.ds, item) JOIN n USING (ds) WHERE cnt * {den} >= {num} * n),
t AS MATERIALIZED (SELECT ds, tid, item FROM items WHERE item IN (SELECT item FROM k)),
c AS MATERIALIZED (SELECT * FROM ({" UNION ALL ".join(lengths)}) CROSS JOIN z)
"""


def sequence_counts_sql(family: str, least: str | Fraction, datasets: str = "ABCD") -> str:
    """``WITH ... c``: every sequence whose leading parts all reach ``least`` somewhere, grown item by item at the earliest place it can go on."""
    num, den = ratio(least)
    sums = ", ".join(f"count(*) FILTER (WHERE ds = '{d}') AS {d}" for d in datasets)
    sizes = ", ".join(f"max(n) FILTER (WHERE ds = '{d}') AS n{d}" for d in datasets)
    return f"""WITH RECURSIVE {FAMILY_SQL[family].strip()},
n AS (SELECT ds, count(*) AS n FROM tx GROUP BY ds), z AS (SELECT {sizes} FROM n),
t AS MATERIALIZED (SELECT ds, tid, p, item, n FROM items JOIN n USING (ds)),
g AS (SELECT ds, tid, item AS itemset, min(p) AS p, 1 AS len FROM t GROUP BY ds, tid, item
 UNION ALL SELECT ds, tid, itemset, p, len FROM (SELECT *, max(CASE WHEN cnt * {den} >= {num} * n THEN 1 ELSE 0 END) OVER (PARTITION BY itemset) AS ok
  FROM (SELECT *, count(*) OVER (PARTITION BY itemset, ds) AS cnt
   FROM (SELECT g.ds, g.tid, g.itemset || '|' || t.item AS itemset, min(t.p) AS p, g.len + 1 AS len, t.n FROM g JOIN t ON t.ds = g.ds AND t.tid = g.tid AND t.p > g.p GROUP BY ALL))) WHERE ok = 1),
c AS MATERIALIZED (SELECT * FROM (SELECT itemset, len, {sums} FROM g GROUP BY itemset, len) CROSS JOIN z)
"""


def condition_sql(c: Condition) -> str:
    match c:
        case AtLeast(ds, a):
            return reach(ds, a)
        case Below(ds, a):
            return f"NOT {reach(ds, a)}"
        case Not(p):
            return f"NOT ({condition_sql(p)})"
    return "(" + (" AND " if isinstance(c, And) else " OR ").join(condition_sql(p) for p in c.parts) + ")"


def query_sql(family: str, query: MineQuery | str, max_len: int | None) -> str:
    """The canonical answer of a query."""
    from crossfreq.execute import least_level

    q = parse_query(query) if isinstance(query, str) else query
    clauses = to_dnf(q.cond)
    shown = []
    for d in q.datasets:
        met = [" AND ".join([reach(e, a) for e, a in c.pos.items()] + [f"NOT {reach(e, a)}" for e, a in c.neg.items()]) for c in clauses if d in c.pos]
        shown.append(d if d in q.exact else f"CASE WHEN {' OR '.join(f'({m})' for m in met)} THEN {d} END AS {d}" if met else f"CAST(NULL AS BIGINT) AS {d}")
    grown = sequence_counts_sql(family, least_level(q), "".join(q.datasets)) if family in ORDERED else counts_sql(family, max_len, least_level(q), "".join(q.datasets))
    return grown + f"SELECT itemset, len, {', '.join(shown)} FROM c WHERE {condition_sql(q.cond)}"
