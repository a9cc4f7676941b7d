"""Itemizers: tables to transactions ``ds, tid, items`` with sorted distinct labels.

The perturbed families shift a fixed share of values by a hash of the row's keys, so that datasets differ in a known way.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from crossfreq.sources.tables import table

REGIONS = {"AMERICA": ("A", 0), "ASIA": ("B", 1), "EUROPE": ("C", 2), "AFRICA": ("D", 3)}
EVENTS = {"error": ("A", 0), "click": ("B", 1), "view": ("C", 2), "purchase": ("D", 3)}
LANGS = {"de": "A", "en": "B", "es": "C", "fr": "D"}
ROLES = {"user": "A", "assistant": "B", "system": "C"}


def _pick(c: Column, names: dict) -> Column:
    out = None
    for k, v in names.items():
        out = F.when(c == k, F.lit(v)) if out is None else out.when(c == k, F.lit(v))
    return out


def _items(*cols: Column) -> Column:
    return F.array_sort(F.array_distinct(F.array(*cols)))


def line_hash() -> Column:
    return (F.col("l_orderkey") * 7919 + F.col("l_linenumber") * 104729 + F.col("l_partkey") * 31) % 100


def regional_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lines of the four regions with their dimensions; ``ds``, rank ``r`` and hash ``h``."""
    region = table(spark, sf_dir, "region").where(F.col("r_name").isin(list(REGIONS)))
    region = region.select("r_regionkey", _pick(F.col("r_name"), {k: v[0] for k, v in REGIONS.items()}).alias("ds"), _pick(F.col("r_name"), {k: v[1] for k, v in REGIONS.items()}).alias("r"))
    who = table(spark, sf_dir, "customer").join(table(spark, sf_dir, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(region), F.col("n_regionkey") == F.col("r_regionkey"))
    orders = table(spark, sf_dir, "orders").join(who, F.col("o_custkey") == F.col("c_custkey"))
    lines = table(spark, sf_dir, "lineitem").join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    return lines.join(table(spark, sf_dir, "part"), F.col("l_partkey") == F.col("p_partkey")).withColumn("h", line_hash())


def basket_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What the baskets need of the regional lines."""
    return regional_lines(spark, sf_dir).select("ds", "r", "h", "l_orderkey", "l_partkey", "p_brand", "p_type")


def basket(spark: SparkSession, sf_dir: str, perturbed: bool = True, strength: int = 80) -> DataFrame:
    """An order's brands, types and departments; ``strength``: per cent of the lines whose brand moves with the pair of regions."""
    return as_baskets(basket_lines(spark, sf_dir), perturbed, strength)


def as_baskets(rows: DataFrame, perturbed: bool = True, strength: int = 80) -> DataFrame:
    """``basket`` of given lines."""
    brand, dept, r, h = F.regexp_extract("p_brand", r"(\d+)", 1).cast("int"), (F.col("l_partkey") % 8).cast("int"), F.col("r"), F.col("h")
    if perturbed:
        brand = (
            F.when((r < 2) & brand.between(1, 6) & (h < strength), brand + 6)
            .when((r >= 2) & brand.between(7, 12) & (h < strength), brand - 6)
            .when((r == 3) & brand.between(13, 15) & (h < 90), brand + 3)
            .otherwise(brand)
        )
        dept = F.when(h % 50 < 42, dept - dept % 4 + r).otherwise(dept)
    rows = rows.select("ds", "l_orderkey", F.array(F.concat(F.lit("b="), brand), F.concat(F.lit("t="), "p_type"), F.concat(F.lit("d="), dept)).alias("i"))
    own = F.array_sort(F.array_distinct(F.flatten(F.collect_list("i"))))
    return rows.groupBy("ds", "l_orderkey").agg(own.alias("items")).select("ds", F.col("l_orderkey").cast("string").alias("tid"), "items")


#: A prime for hashes in whole numbers that every engine works out alike.
PRIME = 2_147_483_647
#: The wide family: parts, patterns that a region draws from, and how far apart their parts start.
PARTS, PATTERNS, STRIDE = 2000, 30, 14


def spread(x: Column) -> Column:
    """A number below ``PRIME``, squared after a multiplication so that neighbours part."""
    y = x % PRIME * 48271 % PRIME
    return y * y % PRIME


def wide(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders over two thousand parts with planted patterns of 8 or 10 parts, for low levels and long itemsets.

    An order has its own parts and one pattern, of which some parts are missing. Most patterns are a region's own; one is in all four regions, one in
    A to C, two in A and B, two others in C and D. The second region of a pair loses more parts.
    """
    r, q = F.col("r"), F.col("q")
    orders = regional_lines(spark, sf_dir).groupBy("ds", "r", "l_orderkey").agg(F.collect_set((F.col("l_partkey") % PARTS).cast("int")).alias("own"))
    orders = orders.withColumn("q", (spread(F.col("l_orderkey")) % PATTERNS).cast("int"))
    pattern = F.when(q == 0, 124).when((q == 1) & (r < 3), 125).when(q.between(2, 3), 118 + F.floor(r / 2) * 2 + q).otherwise(r * PATTERNS + q).cast("int")
    orders = orders.withColumn("p", pattern)
    places = F.filter(F.sequence(F.lit(0), 7 + 2 * (F.col("p") % 2)), lambda i: spread(F.col("l_orderkey") % PRIME * 16 + i) % 100 >= 12 + 6 * (r % 2))
    items = F.array_union("own", F.transform(places, lambda i: (F.col("p") * STRIDE + i).cast("int")))
    return orders.select("ds", F.col("l_orderkey").cast("string").alias("tid"), F.array_sort(F.transform(items, lambda x: F.concat(F.lit("p="), x))).alias("items"))


def plain_basket(spark: SparkSession, sf_dir: str) -> DataFrame:
    return basket(spark, sf_dir, perturbed=False)


def census(spark: SparkSession, sf_dir: str, perturbed: bool = True) -> DataFrame:
    """A line as a record of twelve attribute=value items."""
    r, h = F.col("r"), F.col("h")
    q = F.floor((F.col("l_quantity") - 1) / 10).cast("int")
    di = F.floor(F.round(F.col("l_discount") * 100) / 4).cast("int")
    ta = F.floor(F.round(F.col("l_tax") * 100) / 3).cast("int")
    sz = F.floor((F.col("p_size") - 1) / 10).cast("int")
    if perturbed:
        q = F.when((r < 2) & (q == 0) & (h < 75), 1).when((r >= 2) & (q == 1) & (h < 75), 0).otherwise(q)
        ta = F.when((r == 3) & (ta == 0) & (h < 85), 1).otherwise(ta)
        sz = F.when((h < 85) & (sz != 4), r).otherwise(sz)
    ab = F.when(F.col("c_acctbal") < 0, "neg").when(F.col("c_acctbal") < 5000, "lo").otherwise("hi")
    parts = {"rf": F.col("l_returnflag"), "ls": F.col("l_linestatus"), "q": q, "di": di, "ta": ta, "yr": F.year("l_shipdate"), "seg": F.col("c_mktsegment"), "pri": F.col("o_orderpriority"), "st": F.col("o_orderstatus"), "pt": F.col("p_type"), "sz": sz, "ab": ab}
    tid = F.concat_ws("-", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.col("l_quantity").cast("long"))
    return regional_lines(spark, sf_dir).select("ds", tid.alias("tid"), _items(*[F.concat(F.lit(f"{k}="), v) for k, v in parts.items()]).alias("items"))


def intrusion(spark: SparkSession, sf_dir: str, perturbed: bool = True) -> DataFrame:
    """An event as a record of nine items; purchases stand for the normal set."""
    e = table(spark, sf_dir, "events").where(F.col("event_type").isin(list(EVENTS)))
    r = _pick(F.col("event_type"), {k: v[1] for k, v in EVENTS.items()})
    h = (F.col("event_id") * 7919 + F.col("user_id") * 104729) % 100
    k = F.get_json_object("props", "$.k").cast("int")
    hq = F.floor(F.hour("ts") / 6).cast("int")
    value = F.col("value")
    v = F.when(value < 10, 0).when(value < 30, 1).when(value < 80, 2).otherwise(3)
    if perturbed:
        hq = F.when(h < 70, r).otherwise(hq)
        v = F.when((r == 3) & (h < 80), 3).when((r < 3) & (h % 50 < 30), 0).otherwise(v)
    land = F.when(((r < 3) & (h < 90)) | ((r == 3) & (h < 20)), 1).otherwise(0)
    flag = F.when((r == 3) & (h % 10 < 7), "SF").otherwise("S0")
    svc = F.when(h < 88, r).otherwise(9) if perturbed else F.lit(9)
    we = F.when(F.dayofweek("ts").isin(1, 7), "y").otherwise("n")
    parts = {"hq": hq, "we": we, "ub": (F.col("user_id") % 5).cast("int"), "v": v, "kb": F.floor(k / 25).cast("int"), "kp": k % 2, "land": land, "flag": flag, "svc": svc}
    return e.select(_pick(F.col("event_type"), {x: y[0] for x, y in EVENTS.items()}).alias("ds"), F.col("event_id").cast("string").alias("tid"), _items(*[F.concat(F.lit(f"{a}="), b) for a, b in parts.items()]).alias("items"))


def words(text: Column) -> Column:
    """Distinct lower-cased words of two letters or more, sorted."""
    return F.array_sort(F.array_distinct(F.regexp_extract_all(F.lower(F.coalesce(text, F.lit(""))), F.lit(r"\p{L}{2,}"), F.lit(0))))


def doc(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = table(spark, sf_dir, "documents").where(F.col("lang").isin(list(LANGS)))
    return d.select(_pick(F.col("lang"), LANGS).alias("ds"), F.col("doc_id").cast("string").alias("tid"), words(F.col("text")).alias("items"))


def quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words of labelled documents: A good, B good but toxic, C poor, D poor and toxic."""
    d = table(spark, sf_dir, "documents").join(table(spark, sf_dir, "labels"), "doc_id")
    ds = F.when((F.col("quality") == 1) & (F.col("toxic") == 0), "A").when(F.col("quality") == 1, "B").when(F.col("toxic") == 0, "C").otherwise("D")
    return d.select(ds.alias("ds"), F.col("doc_id").cast("string").alias("tid"), words(F.col("text")).alias("items"))


def conv(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = table(spark, sf_dir, "conversations").where(F.col("role").isin(list(ROLES)))
    return c.select(_pick(F.col("role"), ROLES).alias("ds"), F.concat_ws("-", "conv_id", "turn").alias("tid"), words(F.col("text")).alias("items"))


def page(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distinct names of opening tags."""
    tags = F.array_sort(F.array_distinct(F.regexp_extract_all(F.coalesce("html", F.lit("")), F.lit("<([a-z][a-z0-9]*)"), F.lit(1))))
    return table(spark, sf_dir, "pages").select(F.lit("A").alias("ds"), F.col("page_id").cast("string").alias("tid"), tags.alias("items"))


def vector(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Signs of the components that are larger than 0.1 in size."""
    v = table(spark, sf_dir, "embeddings")
    label = F.col("label")
    ds = F.when(label < 3, "A").when(label < 6, "B").when(label < 8, "C").otherwise("D")
    item = lambda x, i: F.when(x > 0.1, F.concat(i, F.lit("+"))).when(x < -0.1, F.concat(i, F.lit("-")))
    return v.select(ds.alias("ds"), F.col("vec_id").cast("string").alias("tid"), F.array_sort(F.filter(F.transform("embedding", item), lambda x: x.isNotNull())).alias("items"))


def userday(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What a user did on a day: hours and bands of k."""
    e = table(spark, sf_dir, "events")
    k = F.floor(F.get_json_object("props", "$.k").cast("int") / 25).cast("int")
    rows = e.select("user_id", F.to_date("ts").alias("day"), F.array(F.concat(F.lit("h="), F.hour("ts")), F.concat(F.lit("kb="), k)).alias("i"))
    own = F.array_sort(F.array_distinct(F.flatten(F.collect_list("i"))))
    return rows.groupBy("user_id", "day").agg(own.alias("items")).select(F.lit("A").alias("ds"), F.concat_ws("-", F.col("user_id").cast("string"), F.col("day").cast("string")).alias("tid"), "items")


def session(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What a user did in three days, in order: sequences of event types, repeats included; users are dealt to four datasets."""
    e = table(spark, sf_dir, "events")
    r, kind = F.col("user_id") % 4, F.col("event_type")
    h = (F.col("event_id") * 7919 + F.col("user_id") * 104729) % 100
    item = (
        F.when((r < 2) & (kind == "view") & (h < 70), "click").when((r >= 2) & (kind == "click") & (h < 70), "view")
        .when((r == 3) & (kind == "signup") & (h < 90), "error").when((kind == "purchase") & (h % 50 < 42), F.concat(F.lit("buy"), r.cast("string"))).otherwise(kind)
    )
    rows = e.select("user_id", "ts", "event_id", F.floor((F.dayofmonth("ts") - 1) / 3).cast("string").alias("span"), item.alias("item"), r.alias("r"))
    ordered = F.transform(F.array_sort(F.collect_list(F.struct("ts", "event_id", "item"))), lambda x: x["item"])
    out = rows.groupBy("user_id", "r", "span").agg(ordered.alias("items"))
    return out.select(F.element_at(F.array(*[F.lit(d) for d in "ABCD"]), (F.col("r") + 1).cast("int")).alias("ds"), F.concat_ws("-", F.col("user_id").cast("string"), "span").alias("tid"), "items")


#: Families whose transactions are ordered: their patterns are sequences.
ORDERED = {"session"}
FAMILIES = {"basket": basket, "wide": wide, "plain_basket": plain_basket, "census": census, "intrusion": intrusion, "doc": doc, "quality": quality, "conv": conv, "page": page, "vector": vector, "userday": userday, "session": session}
