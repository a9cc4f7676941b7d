"""Secret scan: patterns, and a battery of randomness tests for strings that no pattern names. DataFrame expressions only.

Candidate strings get an inferred encoding (decimal, hexadecimal, base32, letters, letters and digits, base64 or its URL form). Three tests ask whether
their characters may be uniform over that alphabet: chi-squared of the counts, runs above and below the alphabet's middle, and serial
correlation; the battery's p is three times the least, and a candidate below ``BATTERY`` is not random.

Passing is no evidence yet, least of all for short strings. So the other side is asked as well: how much likelier is the string as uniform signs of
its encoding than as text? Text is the best of four models (lower case, upper case, mixed, numbers) of single signs, with letters as frequent as in
European prose. That ratio, times the battery's p over 0.05 where that is below 1, is at least ``x`` with chance ``1 / x`` at most if the string is
text, whatever its encoding; so its inverse is a p-value. Decimal digits alone tell nothing: their ratio is 1. The
Benjamini-Hochberg rule accepts candidates at rate ``RATE`` within their band of lengths over the whole corpus; it needs only a histogram of
p-values per band (fixed number of bins), so nothing grows on the driver.

Defined results. A null text is empty and has no spans. Spans are code points, end exclusive, ordered by start, then kind; a base span
is never dropped. Repeated rows are reported each. Other columns are ignored.
"""

from __future__ import annotations



from math import log10

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from crossfreq.llm.common import cut, text_of


def either_case(word: str) -> str:
    return "".join(f"[{c.upper()}{c}]" if c.isalpha() else c for c in word)


ASSIGN = "(" + "|".join(either_case(w) for w in ("password", "passwd", "secret", "token", "api_?key")) + r""")["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
#: kind, pattern, group that must be long enough, least length.
#: The last two take whole runs, so the least length may stand in the pattern.
BASE = (("assign", ASSIGN, 2, 6), ("access", "AKIA[A-Z0-9]{16,}", 0, 20), ("hex", "[0-9a-f]{24,}", 0, 24))
#: A cheap test that every text with a span passes.
MAYBE = {"assign": ASSIGN.removesuffix("+)") + "{6})", "access": "AKIA[A-Z0-9]{16}", "hex": "[0-9a-f]{24}"}
CANDIDATE = "[A-Za-z0-9+/_-]{20,}={0,2}"
MAYBE_CANDIDATE = "[A-Za-z0-9+/_-]{20}"

#: Encodings in order of inference: name, pattern, alphabet. Fixed values.
LOWER, UPPER, DIGITS = "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789"
ENCODINGS = (
    ("digits", "^[0-9]+$", DIGITS),
    ("hex", "^[0-9a-f]+$", DIGITS + "abcdef"),
    ("HEX", "^[0-9A-F]+$", DIGITS + "ABCDEF"),
    ("lower", "^[a-z]+$", LOWER),
    ("upper", "^[A-Z]+$", UPPER),
    ("base32", "^[A-Z2-7]+=*$", UPPER + "234567"),
    ("lower_digits", "^[a-z0-9]+$", LOWER + DIGITS),
    ("upper_digits", "^[A-Z0-9]+$", UPPER + DIGITS),
    ("letters", "^[A-Za-z]+$", UPPER + LOWER),
    ("letters_digits", "^[A-Za-z0-9]+$", UPPER + LOWER + DIGITS),
    ("base64url", "^[A-Za-z0-9_-]+=*$", UPPER + LOWER + DIGITS + "-_"),
    ("base64", "", UPPER + LOWER + DIGITS + "+/"),
)
SIGNS = "+/_-"
#: Letters in European prose, parts of a thousand, about. Fixed values.
SHARES = {"a": 87, "b": 14, "c": 33, "d": 45, "e": 150, "f": 14, "g": 17, "h": 31, "i": 71, "j": 4, "k": 5, "l": 45, "m": 27, "n": 76, "o": 61, "p": 19, "q": 6, "r": 66, "s": 74, "t": 68, "u": 41, "v": 11, "w": 11, "x": 2, "y": 8, "z": 5}
#: Shares of lower-case and upper-case letters, digits and other signs in the four models of text.
TEXT_MODELS = ((0.83, 0.05, 0.06, 0.06), (0.05, 0.83, 0.06, 0.06), (0.45, 0.25, 0.2, 0.1), (0.12, 0.12, 0.7, 0.06))
#: Bands of length: a candidate belongs to the last one it reaches. Bins of -log10 p.
BANDS, BIN, BINS = (20, 28, 40, 64, 128), 20, 600
RATE, BATTERY = 0.01, 0.001


def let(value: Column, use) -> Column:
    """``use(value)`` with ``value`` worked out once."""
    return F.get(F.transform(F.array(value), use), F.lit(0))


def spans_of(text: Column, pattern: str, group: int = 0, least: int = 0) -> Column:
    """``array<struct<s, e, m>>`` of leftmost non-overlapping matches whose ``group`` has ``least`` characters at least."""
    found, value = F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), F.regexp_extract_all(text, F.lit(pattern), F.lit(group))
    steps = F.arrays_zip(F.transform(F.split(text, pattern, -1), lambda p: F.length(p)).alias("gap"), found.alias("m"), value.alias("v"))
    zero = F.struct(F.lit(0).alias("at"), F.expr("cast(array() as array<struct<s:int,e:int,m:string>>)").alias("out"))

    def step(acc: Column, x: Column) -> Column:
        start = acc["at"] + x["gap"]
        end = start + F.coalesce(F.length(x["m"]), F.lit(0))
        keep = x["m"].isNotNull() & (F.length(x["v"]) >= least)
        return F.struct(end.alias("at"), F.when(keep, F.concat(acc["out"], F.array(F.struct(start.alias("s"), end.alias("e"), x["m"].alias("m"))))).otherwise(acc["out"]).alias("out"))

    return F.aggregate(steps, zero, step, lambda acc: acc["out"])


def tail(z: Column) -> Column:
    """Upper tail of the normal distribution, by a logistic curve."""
    z = F.least(F.greatest(z, F.lit(-20.0)), F.lit(20.0))
    return 1 / (1 + F.exp(1.5976 * z + 0.07056 * z * z * z))


def battery(token: Column) -> Column:
    """``struct<battery, odds>`` of a string: the battery's p, and the decimal logarithm of how much likelier it is as random signs than as text."""
    name = F.coalesce(*[F.when(token.rlike(p), F.lit(k)) if p else F.lit(k) for k, p, _ in ENCODINGS])
    total = sum(SHARES.values())
    rare = F.array(*[F.lit(v) for v in (0.0, *[log10(SHARES[c] / total) for c in LOWER])])

    def tests(x: Column) -> Column:
        t, name = x["t"], x["e"]
        by = lambda f: _choose(name, {k: f(a) for k, _, a in ENCODINGS})
        half = by(lambda a: F.translate(t, a, "L" * (len(a) // 2) + "H" * (len(a) - len(a) // 2)))
        order = by(lambda a: F.transform(F.split(t, ""), lambda c: _place(a, c)))
        size = by(lambda a: F.lit(float(len(a))))
        squares = F.aggregate(F.array_distinct(F.split(t, "")), F.lit(0.0), lambda acc, c: acc + F.pow(F.length(t) - F.length(F.replace(t, c, F.lit(""))), F.lit(2)))
        letters = F.aggregate(F.split(F.lower(t), ""), F.lit(0.0), lambda acc, c: acc + F.get(rare, F.call_function("locate", c, F.lit(LOWER))))
        many = {k: F.length(F.regexp_replace(t, p, "")).cast("double").alias(k) for k, p in (("nl", "[^a-z]+"), ("nu", "[^A-Z]+"), ("nd", "[^0-9]+"), ("ns", "[A-Za-z0-9]+"))}
        return F.struct(F.length(t).cast("double").alias("n"), size.alias("k"), squares.alias("sq"), (F.regexp_count(half, F.lit("H+")) + F.regexp_count(half, F.lit("L+"))).cast("double").alias("runs"), F.length(F.replace(half, F.lit("H"), F.lit(""))).cast("double").alias("low"), order.alias("o"), letters.alias("rare"), *many.values())

    def sums(s: Column) -> Column:
        mean = F.aggregate(s["o"], F.lit(0.0), lambda a, v: a + v) / s["n"]
        names = ("n", "k", "sq", "runs", "low", "rare", "nl", "nu", "nd", "ns")
        return let(mean, lambda m: F.struct(*[s[c].alias(c) for c in names], F.aggregate(s["o"], F.lit(0.0), lambda a, v: a + (v - m) * (v - m)).alias("var"), F.aggregate(F.zip_with(s["o"], F.slice(s["o"], 2, 2**30), lambda a, b: (a - m) * (b - m)), F.lit(0.0), lambda a, v: a + F.coalesce(v, F.lit(0.0))).alias("cov")))

    def verdict(s: Column) -> Column:
        n, k = s["n"], s["k"]
        chi, df = k * s["sq"] / n - n, k - 1
        evenness = (F.pow(F.greatest(chi, F.lit(1e-9)) / df, F.lit(1 / 3)) - (1 - 2 / (9 * df))) / F.sqrt(2 / (9 * df))
        high = n - s["low"]
        mu = 2 * s["low"] * high / n + 1
        sd = F.sqrt(F.greatest((mu - 1) * (mu - 2) / (n - 1), F.lit(1e-9)))
        corr = F.when(s["var"] > 0, s["cov"] / s["var"]).otherwise(F.lit(1.0))
        p = F.least(F.lit(1.0), 3 * F.least(tail(evenness), 2 * tail(F.abs(s["runs"] - mu) / sd), 2 * tail(F.abs(corr + 1 / n) * F.sqrt(n))))
        text = F.greatest(*[s["rare"] + s["nl"] * log10(a) + s["nu"] * log10(b) + s["nd"] * log10(c / len(DIGITS)) + s["ns"] * log10(d / len(SIGNS)) for a, b, c, d in TEXT_MODELS])
        odds = F.when(k > len(DIGITS), -n * F.log10(k) - text).otherwise(F.lit(0.0))
        return let(p, lambda p: F.struct(p.alias("battery"), F.when(k > len(DIGITS), odds + F.log10(F.greatest(F.least(F.lit(1.0), p / 0.05), F.lit(1e-29)))).otherwise(F.lit(0.0)).alias("odds")))

    return let(let(let(F.struct(F.regexp_replace(token, "=+$", "").alias("t"), name.alias("e")), tests), sums), verdict)


def _choose(name: Column, by: dict[str, Column]) -> Column:
    out = None
    for k, c in by.items():
        out = F.when(name == k, c) if out is None else out.when(name == k, c)
    return out


def _place(alphabet: str, c: Column) -> Column:
    return F.call_function("locate", c, F.lit(alphabet)).cast("double")


def scanned(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``_id, _assign, _access, _hex, _cand``: base spans, and candidates with both figures, their band and bin; no texts."""
    t = F.col("_t")
    rows = docs.select(F.col(id_col).alias("_id"), text_of(text_col).alias("_t"))
    band = lambda n: sum(((n >= b).cast("int") for b in BANDS[1:]), F.lit(0))
    bare = lambda spans: F.transform(spans, lambda c: F.struct(c["s"].alias("s"), c["e"].alias("e")))

    def judged(c: Column) -> Column:
        return let(battery(c["m"]), lambda b: F.struct(c["s"].alias("s"), c["e"].alias("e"), b["battery"].alias("battery"), F.least(F.greatest(F.floor(b["odds"] * BIN), F.lit(0)), F.lit(BINS)).cast("int").alias("bin"), band(c["e"] - c["s"]).alias("band")))

    none = F.expr("cast(array() as array<struct<s:int,e:int>>)")
    base = [F.when(t.rlike(MAYBE[k]), bare(spans_of(t, p, g, n))).otherwise(none).alias(f"_{k}") for k, p, g, n in BASE]
    return rows.select("_id", *base, F.when(t.rlike(MAYBE_CANDIDATE), F.transform(spans_of(t, CANDIDATE), judged)).alias("_cand"))


def cutoffs(histogram: list[tuple[int, int, int]], rate: float = RATE) -> dict[int, int]:
    """Least accepted bin of each band by the Benjamini-Hochberg rule; ``histogram``: band, bin, count."""
    out = {}
    for band in {b for b, _, _ in histogram}:
        bins = sorted(((i, n) for b, i, n in histogram if b == band), reverse=True)
        total, above = sum(n for _, n in bins), 0
        for i, n in bins:
            above += n
            if 10 ** (-i / BIN) <= rate * above / total:
                out[band] = i
    return out


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", rate: float = RATE) -> DataFrame:
    """``doc_id, n_assign, n_access, n_hex, n_random, base_sha256, spans``, one row per row of ``docs``."""
    rows = cut(scanned(docs, id_col, text_col))  # texts are read once
    histogram = rows.where("_cand is not null").select(F.explode("_cand").alias("c")).groupBy("c.band", "c.bin").count().collect()  # fixed number of bins
    accept = cutoffs([tuple(r) for r in histogram], rate)
    passes = lambda c: (c["battery"] >= BATTERY) & (_choose(c["band"].cast("string"), {str(b): c["bin"] >= i for b, i in accept.items()}) if accept else F.lit(False))
    part = lambda col, order: F.transform(col, lambda c: F.struct(c["s"].alias("s"), F.lit(order).alias("o"), c["e"].alias("e")))
    rows = rows.withColumn("_random", F.filter(F.coalesce("_cand", F.expr("cast(array() as array<struct<s:int,e:int,battery:double,bin:int,band:int>>)")), lambda c: F.coalesce(passes(c), F.lit(False))))
    base = F.concat(*[part(F.col(f"_{k}"), i) for i, (k, *_) in enumerate(BASE)])
    kinds = F.array(*[F.lit(k) for k, *_ in BASE], F.lit("random"))
    said = lambda spans: F.array_join(F.transform(F.array_sort(spans), lambda c: F.concat_ws(":", F.get(kinds, c["o"]), c["s"], c["e"])), ",")
    rows = rows.withColumn("_base", base).withColumn("_all", F.concat("_base", part(F.col("_random"), len(BASE))))
    return rows.select(F.col("_id").alias("doc_id"), *[F.size(f"_{k}").cast("long").alias(f"n_{k}") for k in ("assign", "access", "hex", "random")], F.sha2(said(F.col("_base")).cast("binary"), 256).alias("base_sha256"), said(F.col("_all")).alias("spans"))

