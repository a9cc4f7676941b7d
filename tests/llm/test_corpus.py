"""The corpus operators against brute force, exact round trips and held-out accuracy."""

import base64
import gzip
import hashlib
import random
import re
from collections import Counter, defaultdict

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from crossfreq.llm import components, exact, mixing, packing, pii, quality, registry, secrets, simhash, syncmers, tokens, warc

DOCS = "doc_id long, text string, lang string, source string, n_chars long, _id string, _t int, key int, hash int"


@pytest.fixture(scope="module")
def corpus(sf):
    rows = duckdb.sql(f"SELECT doc_id, text FROM '{sf}/documents.parquet' ORDER BY doc_id").fetchall()
    return {i: t or "" for i, t in rows}


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty and long texts, ties, repeated rows and clashing column names."""
    long = " ".join(f"w{i}" for i in range(30000))
    texts = [None, "", " \t ", "one", "One", "a  b", "a b", "a\tb", long, long + " x", "token=abcdefgh", "x" * 50000, "Mr John Smith wrote a.b@c.org"]
    rows = [(i, t, "en" if i % 2 else None, "s", 0, "k", 1, 2, 3) for i, t in enumerate(texts)]
    rows += [rows[3], rows[8], (None, "one", None, None, None, None, None, None, None), (None, None, None, None, None, None, None, None, None)]
    return spark.createDataFrame(rows, DOCS)


def norm(t):
    return re.sub(r"[ \t-\r]+", " ", t or "")


def test_warc_round_trip(spark, sf):
    pages = duckdb.sql(f"SELECT page_id, coalesce(html, '') FROM '{sf}/pages.parquet'").fetchall()
    top = {}
    for i, h in pages:
        top[h] = max(i, top.get(h, i))
    want = sorted((i, len(h.encode()), base64.b32encode(hashlib.sha1(h.encode()).digest()).decode(), "response" if top[h] == i else "revisit", None if top[h] == i else top[h]) for i, h in pages)
    got = registry.op1_arc_to_warc(spark, sf).collect()
    assert all(r.digest_ok for r in got)
    assert sorted(tuple(r)[:5] for r in got) == want


def test_warc_odd_pages(spark):
    big = "é" * (9 << 20)  # over 16 MiB
    rows = [(1, "http://a b", ""), (2, None, None), (3, "u", "x"), (4, "u", "x"), (5, "u", "WARC/1.0\r\n\r\n\n\0"), (6, "u", big), (7, "u", big)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("key", F.lit("clash"))
    got = {r.page_id: r for r in warc.round_trip(df).collect()}
    assert {i: (r.record_type, r.refers_to) for i, r in got.items()} == {1: ("revisit", 2), 2: ("response", None), 3: ("revisit", 4), 4: ("response", None), 5: ("response", None), 6: ("revisit", 7), 7: ("response", None)}
    assert got[6].payload_bytes == len(big.encode()) and all(r.digest_ok for r in got.values())
    least = {r.page_id: r.record_type for r in warc.round_trip(df, least=2).collect()}
    assert least[3] == least[1] == "response" and least[6] == "revisit"
    assert warc.round_trip(df.limit(0)).count() == 0


def test_warc_one_page_two_payloads(spark):
    """A repeated page_id: each record is a revisit by its own payload only."""
    rows = [(1, "u", "aa"), (1, "u", "bbb"), (2, "v", "aa"), (3, "w", "cccc"), (3, "w", "ddddd"), (4, "x", "cccc"), (5, "y", "ddddd")]
    got = warc.round_trip(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()
    want = [(1, 2, "revisit", 2), (1, 3, "response", None), (2, 2, "response", None), (3, 4, "revisit", 4), (3, 5, "revisit", 5), (4, 4, "response", None), (5, 5, "response", None)]
    assert sorted((r.page_id, r.payload_bytes, r.record_type, r.refers_to) for r in got) == want


def test_warc_odd_urls(spark, monkeypatch):
    """Line breaks, very long URLs and URLs like a file's own record are pages like others; files are cut by records."""
    monkeypatch.setattr(warc, "FILE_RECORDS", 2)
    urls = ["http://a\nb", "http://a/" + "x" * 70000, "filedesc://part-0.arc", "a\r\n\r\nb\tc\0", "", None, "http://é/ü?q=1 2"]
    rows = [(i, u, f"page {i % 5}") for i, u in enumerate(urls)]
    got = {r.page_id: r for r in warc.round_trip(spark.createDataFrame(rows, "page_id long, url string, html string").coalesce(1)).collect()}
    assert sorted(got) == list(range(len(urls))) and all(r.digest_ok and r.payload_bytes == 6 for r in got.values())
    assert {i: r.refers_to for i, r in got.items()} == {0: 5, 1: 6, 2: None, 3: None, 4: None, 5: None, 6: None}


def test_arc_versions():
    block = warc.http_block(b"<p>x</p>", 9)
    for v in ("1", "2"):
        data = warc.arc_start(v, "f") + warc.arc_record(v, "http://x y/", block) + warc.arc_record(v, "dns:x", b"1.2.3.4\n", mime="text/dns")
        got = list(warc.parse_arc(data))
        assert [b for _, b in got[1:]] == [block, b"1.2.3.4\n"] and got[1][0]["URL"] == "http://x%20y/"
        assert [warc.warc_type(b, i == 0) for i, (h, b) in enumerate(got)] == ["warcinfo", "response", "resource"]
    with pytest.raises(ValueError):
        list(warc.parse_arc(warc.arc_start("1", "f") + b"http://x 0.0.0.0 20240101 text/html 99\nshort\n"))
    with pytest.raises(ValueError):
        list(warc.parse_arc(b"filedesc://f 0.0.0.0 20240101 text/plain 4\n9 0 "))
    with pytest.raises(ValueError):
        list(warc.parse_arc(warc.arc_record("1", "http://x/", block)))
    zipped = b"".join(gzip.compress(x) for x in (b"a" * 99, b"b"))
    assert list(warc.members(zipped)) == [b"a" * 99, b"b"]
    assert warc.iso_date("199901020304") == "1999-01-02T03:04:00Z"


def brute_spans(t):
    out = []
    for m in re.finditer(r"""(?ai:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", t):
        if len(m[2]) >= 6:
            out.append((m.start(), 0, m.end()))
    out += [(m.start(), 1, m.end()) for m in re.finditer("AKIA[A-Z0-9]+", t) if len(m[0]) >= 20]
    out += [(m.start(), 2, m.end()) for m in re.finditer("[0-9a-f]+", t) if len(m[0]) >= 24]
    return sorted(out)


def said(spans):
    return ",".join(f"{('assign', 'access', 'hex')[k]}:{s}:{e}" for s, k, e in spans)


def check_secrets(rows, texts):
    for r in rows:
        want = brute_spans(texts[r.doc_id])
        assert r.base_sha256 == hashlib.sha256(said(want).encode()).hexdigest(), r
        assert (r.n_assign, r.n_access, r.n_hex) == tuple(sum(k == i for _, k, _ in want) for i in range(3))
        assert [x for x in r.spans.split(",") if x and not x.startswith("random")] == [x for x in said(want).split(",") if x]


def test_secret_base_spans(spark, sf, corpus):
    rows = registry.op2_secret_scan(spark, sf).collect()
    assert len(rows) == len(corpus)
    check_secrets(rows, corpus)


def test_secret_odd_texts(spark):
    texts = ["", "token=token:abcdef", "é𝄞 Token = \"abc.def\" SECRET:'aaaaa", "API_KEY=1234567 apikey:abcdef", "AKIA" + "A" * 15, "AKIA" + "A" * 16 + " AKIAAKIA" + "B1" * 9, "password=ab password=abcdef", "AKIAAKIA1 AKIA" + "AKIA" * 4, "f" * 23, "f" * 24 + "g" + "0" * 30, "token=" + "a1" * 20000]
    df = spark.createDataFrame([(i, t) for i, t in enumerate(texts)] + [(99, None), (5, texts[5])], "doc_id long, text string").withColumn("_t", F.lit(1))
    check_secrets(secrets.scan(df).collect(), {**dict(enumerate(texts)), 99: ""})
    assert secrets.scan(df.limit(0)).count() == 0


def test_randomness_battery(spark, corpus):
    """Random strings of each encoding and length are found; prose, names made of words, numbers and patterns are not."""
    rng, rows = random.Random(3), []
    alphabets = {k: a for k, _, a in secrets.ENCODINGS}
    for k in alphabets:
        for n in (20, 32, 40, 64, 128):
            rows += [(k, n, "".join(rng.choice(alphabets[k]) for _ in range(n))) for _ in range(40)]
    words = [w for t in list(corpus.values())[:400] for w in re.findall("[^\\W\\d_]{2,}", t) if w.isascii()]
    glue = ["", "-", "_", "/"]
    for n in range(400):
        parts = [rng.choice(words) for _ in range(12)]
        text = rng.choice(glue).join(rng.choice([str.lower, str.upper, str.title])(w) for w in parts) if n % 2 else rng.choice(glue).join(parts).lower()
        rows.append(("prose", 0, text))
    rows += [("same", 0, t) for t in ("A" * 44, "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrst", "ab" * 16, "0123456789" * 3, "20240101120000202401021200", "0" * 40, "-" * 30, "0123456789abcdef" * 2)]
    df = spark.createDataFrame([(i, t) for i, (_, _, t) in enumerate(rows)], "doc_id long, text string")
    got = {r.doc_id: r.n_random for r in secrets.scan(df).collect()}
    found = defaultdict(list)
    for i, (k, n, _) in enumerate(rows):
        found[k, n].append(got[i] > 0)
    weak = {k: np.mean(v) for k, v in found.items() if k[0] not in ("prose", "same", "digits") and np.mean(v) < 0.9}
    assert not weak, weak
    assert not any(found["prose", 0]) and not any(found["same", 0]) and not any(x for k, v in found.items() if k[0] == "digits" for x in v)
    assert secrets.cutoffs([(0, 0, 99), (0, 100, 1)]) == {0: 100} and secrets.cutoffs([(0, 0, 99)]) == {}


def test_random_spans_by_brute_force(spark, sf, corpus):
    """The added spans recomputed in plain Python: candidates, battery, likelihood ratio and the rule."""
    import math

    models = [{c: w * f / total for cs, w in zip((secrets.LOWER, secrets.UPPER, secrets.DIGITS, secrets.SIGNS), m, strict=True) for c, f, total in [(c, secrets.SHARES.get(c.lower(), 1) if c.isalpha() else 1, sum(secrets.SHARES.values()) if cs[0].isalpha() else len(cs)) for c in cs]} for m in secrets.TEXT_MODELS]
    tail = lambda z: 0.0 if z > 20 else 1.0 if z < -20 else 1 / (1 + math.exp(1.5976 * z + 0.07056 * z**3))
    cands, hist = [], Counter()
    for i, text in corpus.items():
        for m in re.finditer("[A-Za-z0-9+/_-]{20,}={0,2}", text):
            t = m[0].rstrip("=")
            k, a = next((k, a) for k, p, a in secrets.ENCODINGS if re.search(p, m[0]))
            n, order, half = len(t), [a.find(c) + 1.0 for c in t], ["L" if a.find(c) < len(a) // 2 else "H" for c in t]
            chi, df = len(a) * sum(v * v for v in Counter(t).values()) / n - n, len(a) - 1
            runs, low = 1 + sum(x != y for x, y in zip(half, half[1:])), half.count("L")
            mu = 2 * low * (n - low) / n + 1
            sd, mean = math.sqrt(max((mu - 1) * (mu - 2) / (n - 1), 1e-9)), sum(order) / n
            var, cov = sum((v - mean) ** 2 for v in order), sum((x - mean) * (y - mean) for x, y in zip(order, order[1:]))
            corr = cov / var if var > 0 else 1.0
            battery = min(1.0, 3 * min(tail(((max(chi, 1e-9) / df) ** (1 / 3) - (1 - 2 / (9 * df))) / math.sqrt(2 / (9 * df))), 2 * tail(abs(runs - mu) / sd), 2 * tail(abs(corr + 1 / n) * math.sqrt(n))))
            prose = 0.0 if k == "digits" else max(sum(math.log10(x.get(c, 1)) for c in t) for x in models)
            odds = 0.0 if k == "digits" else -n * math.log10(len(a)) - prose + math.log10(max(min(1.0, battery / 0.05), 1e-29))
            band, at = sum(len(m[0]) >= b for b in secrets.BANDS[1:]), min(max(math.floor(odds * secrets.BIN), 0), secrets.BINS)
            hist[band, at] += 1
            cands.append((i, m.start(), m.end(), battery, band, at, odds * secrets.BIN))
    accept = secrets.cutoffs([(b, i, n) for (b, i), n in hist.items()])
    want = {(i, s, e) for i, s, e, battery, band, at, _ in cands if battery >= secrets.BATTERY and band in accept and at >= accept[band]}
    got = {(r.doc_id, int(x.split(":")[1]), int(x.split(":")[2])) for r in registry.op2_secret_scan(spark, sf).collect() for x in r.spans.split(",") if x.startswith("random")}
    edge = {(i, s, e) for i, s, e, b, band, at, x in cands if abs(b - secrets.BATTERY) < 1e-6 or band in accept and abs(x - accept[band]) < 1e-6}
    assert got ^ want <= edge and len(want) > 10


def test_pii(spark, sf, corpus):
    rows = registry.op3_pii_surrogates(spark, sf).collect()
    assert len(rows) == len(corpus)
    seen = {}
    for r in rows:
        old = corpus[r.doc_id]
        found = pii.find(old)
        assert r.n_entities == len(found)
        if not found:
            assert r.text == old
        for s, e, kind in found:
            assert old[s:e] not in r.text
            if kind == "email":
                assert old[s:e].lower().split("@")[1] not in r.text
    # over the corpus: one surrogate for an entity, different ones for different entities, none of them a real value
    to, back = {}, {}
    for r in rows:
        old, shift = corpus[r.doc_id], 0
        for s, e, kind in pii.find(old):
            rest = [x for x in pii.find(r.text) if x[0] == s + shift]
            new = r.text[s + shift : rest[0][1]] if rest else None
            if kind in ("email", "ip", "phone", "card", "social", "bank"):
                assert new is not None and rest[0][2] == kind, (old[s:e], r.text[s + shift : s + shift + 40])
                (_, a), (_, b) = pii.units(kind, old[s:e])[0], pii.units(kind, new)[0]
                assert to.setdefault((kind, a), b) == b and back.setdefault((kind, b), a) == a
                seen[kind, a] = b
                shift += len(new) - (e - s)
    assert len(seen) > 20 and not {(k, b) for (k, _), b in seen.items()} & set(seen)


def test_pii_names(spark):
    """One surrogate for a person over forms of address, bare mentions and documents; distinct persons stay distinct."""
    texts = [
        "Dr Anna Smith came. Ms Anna Smith left; Smith said so, and so did Anna.",
        "Prof Anna Weber met Mr O'Brien. O'Brien, SMITH and smith.",
        "Herr Anna Berg is one, Frau Kim Berg another; Dr Kim Lee a third. Kim Lee!",
        *[f"Mr {chr(65 + i)}{chr(97 + j)}ri Jones" for i in range(26) for j in range(10)],
    ]
    got = {r.doc_id: r.text for r in pii.replace_all(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), b"k").collect()}
    a = re.fullmatch(r"Dr (\w+) (\w+) came\. Ms (\w+) (\w+) left; (\w+) said so, and so did (\w+)\.", got[0])
    assert a and a[1] == a[3] == a[6] and a[2] == a[4] == a[5] and not {"Anna", "Smith"} & set(a.groups())
    b = re.fullmatch(r"Prof (\w+) (\w+) met Mr (\w'\w+)\. (\w'\w+), SMITH and smith\.", got[1])
    assert b and b[1] == a[1] and b[3] == b[4] != "O'Brien" and b[3][2].isupper()
    c = re.fullmatch(r"Herr (\w+) (\w+) is one, Frau (\w+) (\w+) another; Dr (\w+) (\w+) a third\. (\w+) (\w+)!", got[2])
    assert c and c[1] == a[1] and c[2] == c[4] and c[3] == c[5] == c[7] and c[6] == c[8] and c[2] != c[6]
    first = [re.fullmatch(r"Mr (\w+) (\w+)", got[i]) for i in range(3, len(texts))]
    assert len({m[1] for m in first}) == 260 and len({m[2] for m in first}) == 1
    assert pii.one_gender({"f", ""}) == "f" and pii.one_gender({"f", "m"}) == pii.one_gender({""}) == ""
    real = [("family", v, "", True) for v in ("smith", pii.surrogate(b"k", "family", "smith"))]
    moved = {r.value: r.attempt for r in pii.settle(spark.createDataFrame(real, "kind string, value string, gender string, told boolean"), b"k").collect()}
    assert moved["smith"] > 0  # its first surrogate is somebody's name


def test_pii_formats_and_collisions(spark, odd):
    text = "Frau Anna Weber (Mrs ANNA WEBER) +1 (743) 555-3824, 17435553824, +1 743 555 3824; card 4111 1111 1111 1111, ip 10.2.3.4, г-жа Анна Иванова"
    new, n, _ = pii.replace(text, b"k", {})
    assert n == 7
    names = re.findall(r"Frau (\w+) (\w+) \(Mrs (\w+) (\w+)\)", new)[0]
    assert names[0].upper() == names[2] and names[1].upper() == names[3] and "Anna" not in new
    phones = [re.sub(r"\D", "", m) for m in re.findall(r"\+1 \(\d{3}\) \d{3}-\d{4}|\+1 \d{3} \d{3} \d{4}", new)]
    assert len(phones) == 2 and phones[0] == phones[1] and "555-3824" not in new
    card = re.sub(r"\D", "", re.search(r"card (\d{4} \d{4} \d{4} \d{4})", new)[1])
    assert pii.luhn([int(c) for c in card[:-1]]) == int(card[-1]) and card[0] == "4"
    assert re.search("г-жа [А-Я][а-я]+ [А-Я][а-я]+", new)
    assert pii.replace(text, b"k", {})[0] == new and pii.replace(text, b"other", {})[0] != new
    bank = "IBAN DE89 3704 0044 0532 0130 00, DE89370400440532013000, wrong DE88 3704 0044 0532 0130 00; 123-45-6789, +33 6 12 34 56 78, 2024-2025"
    out = pii.replace(bank, b"k", {})[0]
    a, b = re.findall(r"DE[\d ]{20,25}(?=,)", out)[:2]
    assert a.replace(" ", "") == b.replace(" ", "") != "DE89370400440532013000" and pii.bank_check("DE", b[4:]) == b[2:4]
    assert "wrong DE88 " in out and out.endswith("2024-2025") and "123-45-6789" not in out and re.search(r"\+33 \d \d\d \d\d \d\d \d\d", out)
    tiny = [("email", f"{a}@x.de") for a in "abcdefghijklmnopqrstuvwxyz"] + [("domain", f"{a}.de") for a in "abcdefghijklmnopqrstuvwxyz"]
    units = spark.createDataFrame([(k, v, "", True) for k, v in tiny], "kind string, value string, gender string, told boolean")
    again = {(r.kind, r.value): r.attempt for r in pii.settle(units, b"k").collect() if r.attempt}
    made = Counter((k, pii.surrogate(b"k", k, v, again.get((k, v), 0))) for k, v in tiny)
    assert again and max(made.values()) == 1
    rows = pii.replace_all(odd, b"k").collect()
    assert len(rows) == odd.count() and any("John" in (r.text or "") for r in rows) is False
    assert pii.replace_all(odd.limit(0), b"k").count() == 0


def test_pii_exceptions_beyond_a_broadcast(spark):
    """Texts joined with their own exceptions get the surrogates that a broadcast of all of them gives."""
    texts = [f"write to {a}@{d}.com or {d}@{a}.org" for a in "abcd" for d in "klmn"]
    texts += [texts[0]] * 40 + [None, "", "no one here", " ".join(texts) * 20]
    docs = spark.createDataFrame([(i, t, "x", "y") for i, t in enumerate(texts)], "doc_id long, text string, kind string, _x string").coalesce(2)
    rows = lambda df: sorted(map(tuple, df.collect()), key=str)
    few, many = rows(pii.replace_all(docs, b"k")), rows(pii.replace_all(docs, b"k", most=0))
    assert few == many and len(few) == len(texts)
    assert len({t for _, n, _, t in many if n == 2}) == 16  # distinct texts stay distinct


def brute_components(fps):
    """Smallest id reachable, all pairs compared."""
    ids = sorted(fps, key=lambda i: (i is None, i))
    a = np.array([fps[i] for i in ids], dtype=np.uint64)
    parent = list(range(len(ids)))

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(len(ids)):
        for j in np.flatnonzero(np.bitwise_count(a[i + 1 :] ^ a[i]) <= 4) + i + 1:
            p, q = sorted((root(i), root(int(j))))
            parent[q] = p
    return {ids[i]: ids[root(i)] for i in range(len(ids))}


def plain_fingerprint(t):
    import xxhash

    w = re.findall("[^ \t-\r]+", "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t))
    if not w:
        return 0
    sh = [" ".join(w[i : i + 4]) for i in range(max(1, len(w) - 3))]
    hs = [xxhash.xxh64_intdigest(s.encode(), 42) for s in sh]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


def test_simhash(spark, sf, corpus):
    fps = {i: plain_fingerprint(t) for i, t in corpus.items()}
    want = brute_components(fps)
    got = {r.doc_id: (r.fingerprint, r.component_id) for r in registry.op4_simhash_near_dedup(spark, sf).collect()}
    assert got == {i: (f"{fps[i]:016x}", want[i]) for i in fps}


def test_simhash_dense_families(spark):
    """Planted families and chains of fingerprints, against all pairs; also with more blocks."""
    rng, fps = np.random.default_rng(1), []
    for size in (1, 2, 3, 30, 300):
        x = int(rng.integers(0, 2**64, dtype=np.uint64))
        for _ in range(size):
            for b in rng.integers(0, 64, int(rng.integers(0, 4))):
                x ^= 1 << int(b)
            fps.append(x)
    fps = list(dict.fromkeys(fps))
    want = brute_components(dict(enumerate(fps)))
    signed = spark.createDataFrame([(f - 2**64 if f >= 2**63 else f,) for f in fps], "fp long")
    for n in (len(fps), 2**22, 2**40):
        edges = simhash.links(signed, n)
        roots = {r.node: r.root for r in components.components(edges).collect()}
        by = defaultdict(set)
        for i, f in enumerate(fps):
            s = f - 2**64 if f >= 2**63 else f
            by[roots.get(s, s)].add(i)
        assert sorted(map(sorted, by.values())) == sorted(sorted(i for i in want if want[i] == c) for c in set(want.values()))
        assert edges.count() < 15 * len(fps)


def test_simhash_hot_template(spark, monkeypatch):
    """Very many variants of one fingerprint: no bucket holds them all, and every component stays whole."""
    rng = np.random.default_rng(2)
    flips = 1 << rng.integers(0, 64, (100_000, 4), dtype=np.uint64).astype(object)
    fps = np.unique(np.array([int(a ^ b ^ c ^ d) for a, b, c, d in flips.tolist()], np.uint64) ^ np.uint64(0x0123456789ABCDEF))
    signed = spark.createDataFrame([(int(f),) for f in fps.view(np.int64)], "fp long").repartition(8)
    rows = simhash.buckets(components.cut(simhash.pivot_table(signed)), len(fps))
    assert rows.groupBy("k", "key", "band").count().agg(F.max("count")).first()[0] < len(fps) / 10
    roots = components.components(simhash.links(signed, len(fps)))
    assert roots.count() == len(fps) and roots.select("root").distinct().count() == 1
    monkeypatch.setattr(simhash, "HOT", 20)
    some = rng.choice(fps, 3000, replace=False)
    want = brute_components(dict(enumerate(some.tolist())))
    edges = simhash.links(spark.createDataFrame([(int(f),) for f in some.view(np.int64)], "fp long"), len(some))
    got, at = {r.node: r.root for r in components.components(edges).collect()}, {int(f): i for i, f in enumerate(some.view(np.int64))}
    groups = defaultdict(set)
    for f, i in at.items():
        groups[got.get(f, f)].add(i)
    assert sorted(map(sorted, groups.values())) == sorted(sorted(i for i in want if want[i] == c) for c in set(want.values()))


def test_components(spark):
    rng = random.Random(5)
    edges = [(rng.randrange(200), rng.randrange(200)) for _ in range(150)] + [(1000 + i, 1001 + i) for i in range(60)]
    parent = {x: x for e in edges for x in e}
    for _ in range(300):
        for a, b in edges:
            parent[a] = parent[b] = min(parent[a], parent[b])
    got = {r.node: r.root for r in components.components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert got == {x: p for x, p in parent.items() if any(x in e and e[0] != e[1] for e in edges)}


def test_syncmers(spark, sf, corpus):
    """Every column against brute force: hashes by Spark, anchors, sketches and likeness in plain Python."""
    ids = sorted(corpus, reverse=True)
    after = dict(zip(ids, ids[1:] + ids[:1], strict=True))
    edited = {}
    for a, b in after.items():
        h = len(corpus[a]) // 2
        edited[a] = corpus[a][: len(corpus[a]) - h] + corpus[b][:h]
    split = lambda t: re.split(" ", re.sub(r"[ \t-\r]+", " ", t).strip(" "))
    words = {w for t in [*corpus.values(), *edited.values()] for w in split(t)}
    by_word = {r.w: r.h for r in spark.createDataFrame([(w,) for w in sorted(words)], "w string").select("w", F.xxhash64("w").alias("h")).collect()}
    triples = {tuple(by_word[w] for w in ws[i : i + 3]) for t in [*corpus.values(), *edited.values()] for ws in [split(t)] for i in range(max(1, len(ws) - 2))}
    full = [t for t in triples if len(t) == 3]
    joint = {(r.a, r.b, r.c): r.h for r in spark.createDataFrame(full, "a long, b long, c long").select("a", "b", "c", F.xxhash64("a", "b", "c").alias("h")).collect()}
    short = {tuple(r.s): r.h for r in spark.createDataFrame([(list(t),) for t in triples if len(t) < 3], "s array<long>").select("s", F.xxhash64(F.lit(-3), "s").alias("h")).collect()}

    def brute(t):
        h = [by_word[w] for w in split(t)]
        if len(h) < 3:
            return [(short[tuple(h)], 0)], True
        first = {}
        for i in range(len(h) - 2):
            w = tuple(h[i : i + 3])
            if min(w[0], w[2]) <= w[1]:
                first.setdefault(joint[w], i)
        every = sorted(first.items())
        return every[:64], len(every) <= 64

    def like(x, y):
        (a, whole_a), (b, whole_b) = x, y
        ha, hb = {h for h, _ in a}, {h for h, _ in b}
        seen = sorted(ha | hb)[: None if whole_a and whole_b else 64]
        j = sum(h in ha and h in hb for h in seen) / len(seen)
        return 2 * j / (1 + j)

    own, new = {i: brute(t) for i, t in corpus.items()}, {i: brute(t) for i, t in edited.items()}
    told = lambda sk: "".join(f"{h % 2**64:016X}{i:08X}" for h, i in sk[0])
    rows = registry.op5_closed_syncmers(spark, sf).collect()
    assert len(rows) == len(corpus)
    for r in rows:
        i = r.doc_id
        assert (r.n_chars, r.edited_sha256) == (len(corpus[i]), hashlib.sha256(edited[i].encode()).hexdigest())
        assert (r.fingerprint, r.edited_fingerprint) == (told(own[i]), told(new[i]))
        assert r.near_edited == pytest.approx(like(own[i], new[i])) and r.near_next == pytest.approx(like(own[i], own[after[i]]))
        places = dict(own[i][0])
        shifts = Counter(at - places[h] for h, at in new[i][0] if h in places)
        assert r.shared_edited == sum(shifts.values()) and r.aligned_edited == pytest.approx(max(shifts.values(), default=0) / max(1, sum(shifts.values())))
        assert r.shift_edited == min((d for d, n in shifts.items() if n == max(shifts.values())), default=None)
    apart = [r for r in rows if corpus[r.doc_id] != corpus[after[r.doc_id]] and r.n_chars >= 40]
    assert np.mean([r.near_edited > r.near_next + 0.1 for r in apart]) > 0.98
    assert 0.35 < np.mean([r.near_edited for r in apart]) < 0.75


def test_closed_syncmers_by_hand(spark):
    rng = random.Random(2)
    for k, s in ((3, 1), (5, 2), (8, 4)):
        h = [rng.randrange(50) for _ in range(60)]
        got = spark.createDataFrame([(h,)], "h array<long>").select(syncmers.closed(F.col("h"), k, s)["at"]).first()[0]
        w = k - s + 1
        assert got == [i for i in range(len(h) - w + 1) if min(h[i], h[i + w - 1]) == min(h[i : i + w])]
    texts = [(1, "a b c d e f g h i j k l m n o p"), (2, "z z y a b c d e f g h i j k l")]
    df = syncmers.anchors(spark.createDataFrame(texts, "id long, text string"), "text", "a").select("id", F.inline("a"))
    best = syncmers.matches(df.where("id = 1"), df.where("id = 2")).orderBy(F.desc("anchors")).first()
    assert best["shift"] == 3


def test_syncmers_of_any_length(spark):
    """A few signs more make little difference at any length."""
    rng = random.Random(9)
    rows = []
    for n in (200, 340, *range(350, 451, 4), 2000):
        for _ in range(12):
            t = ""
            while len(t) < n - 8:
                t += f"w{rng.randrange(10**5)} "
            t = t.ljust(n, "x")
            rows.append((n, t, t + " more wd"))
    df = spark.createDataFrame(rows, "n int, a string, b string")
    df = syncmers.sketch(syncmers.sketch(df, "a", "sa"), "b", "sb")
    got = {r.n: r.l for r in df.groupBy("n").agg(F.avg(syncmers.likeness(F.col("sa"), F.col("sb"))).alias("l")).collect()}
    assert all(v > 0.9 for v in got.values()), got


def test_syncmers_without_closed_window(spark):
    """Three words of which the middle one has the least hash have no closed window; they are one anchor, as shorter texts are."""
    h = {r.w: r.h for r in spark.createDataFrame([(f"w{i}",) for i in range(40)], "w string").select("w", F.xxhash64("w").alias("h")).collect()}
    low, *rest = sorted(h, key=h.get)
    a, b = f"{rest[0]} {low} {rest[1]}", f"{rest[2]} {low} {rest[3]}"
    docs = spark.createDataFrame([(4, a), (3, a), (2, b), (1, "")], "doc_id long, text string")
    rows = {r.doc_id: r for r in syncmers.edit_report(docs).collect()}
    assert len(rows) == 4 and all(len(r.fingerprint) == 24 and len(r.edited_fingerprint) >= 24 for r in rows.values())
    assert rows[4].fingerprint == rows[3].fingerprint and rows[4].fingerprint != rows[2].fingerprint != rows[1].fingerprint
    assert (rows[4].near_next, rows[3].near_next, rows[2].near_next) == (1, 0, 0)


def test_syncmers_odd(spark, odd):
    rows = syncmers.edit_report(odd).collect()
    assert len(rows) == odd.count()
    one = syncmers.edit_report(odd.where("doc_id = 4")).first()
    assert one.near_next == 1 and one.n_chars == 3
    assert syncmers.edit_report(odd.limit(0)).count() == 0


def test_token_counts(spark, sf, corpus):
    from crossfreq import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    tk = Tokenizer.from_file(path)
    got = {r.doc_id: (r.n_bytes, r.n_tokens, r.over_limit) for r in registry.op6_token_counts(spark, sf).collect()}
    for i, t in corpus.items():
        n = len(tk.encode(t, add_special_tokens=False).ids)
        assert got[i] == (len(t.encode()), n, n > 512)
    count = tokens.Counter(path, tokens.proven_strings(path))
    rng = random.Random(7)
    pool = [*"ab Z9'st\n\t  .,!-", " ", " ", "　", "\x85", "\x1c", "\x00", "é", "ß", "漢", "字", "😀", "́", "١", "²", "Ⅳ", "ª", "​", "<|endoftext|>", "'ll", "﻿", "᠎"]
    for _ in range(3000):
        t = "".join(rng.choice(pool) for _ in range(rng.randrange(30)))
        assert count(t) == len(tk.encode(t, add_special_tokens=False).ids), repr(t)
    assert len(count.proven) > 45000


def test_share_out():
    assert mixing.share_out(10, [1, 1], [100, 100]) == [5, 5]
    assert mixing.share_out(10, [1, 1], [2, 100]) == [2, 8]
    assert mixing.share_out(10, [8, 1, 1], [1, 100, 100]) == [1, 4.5, 4.5]
    tokens_ = {("a", "x"): 10, ("a", "y"): 100, ("b", "z"): 100}
    w = {("a",): 1, ("b",): 1, ("a", "x"): 1, ("a", "y"): 1, ("b", "z"): 1}
    assert mixing.leaf_budgets(tokens_, 100, w) == {("a", "x"): 10, ("a", "y"): 40, ("b", "z"): 50}
    assert mixing.leaf_budgets(tokens_, 205, w) == {("a", "x"): 10, ("a", "y"): 95, ("b", "z"): 100}
    assert sum(mixing.leaf_budgets(tokens_, 900, w, epochs=2).values()) == 420


def test_mix(spark, sf, corpus):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = mixing.plan_mix(docs, mixing.corpus_tree(), budget=0.9, weights=mixing.corpus_weights).collect()
    assert len(rows) == len(corpus)
    taken = Counter()
    for r in mixing.mix(docs, budget=0.9).select("doc_id").collect():
        taken[r.doc_id] += 1
    assert taken == Counter({r.doc_id: r.copies for r in rows if r.copies})
    leaves = defaultdict(list)
    for r in rows:
        assert r.n_tokens == len(corpus[r.doc_id].encode().split())
        leaves[r.domain, r.lang, r.source].append(r)
    for group in leaves.values():
        total, budget = sum(r.n_tokens for r in group), group[0].leaf_budget
        whole, left = divmod(budget, total)
        assert {r.copies for r in group} <= {whole, whole + 1}
        order = spark.createDataFrame([(r.doc_id, r._x, whole) for r in group], "doc_id long, _x long, w long").select("doc_id", F.xxhash64(F.lit(17), "w", "doc_id", "_x").alias("o")).collect()
        size, got, acc = {r.doc_id: r for r in group}, set(), 0
        for r in sorted(order, key=lambda x: (x.o, x.doc_id)):
            acc += size[r.doc_id].n_tokens
            if acc > left:
                break
            got.add(r.doc_id)
        assert {r.doc_id for r in group if r.copies > whole} == got
    assert abs(sum(r.leaf_budget for r in (g[0] for g in leaves.values())) - 0.9 * sum(r.n_tokens for r in rows)) < len(leaves) + 1


def test_registered_mix_has_shortages_at_two_levels(spark, sf):
    """A language is short inside a domain that isn't (its siblings get the rest), and one whole domain is (the other domains get it)."""
    rows = registry.op7_mix_sources(spark, sf).collect()
    have, give = Counter(), {}
    for r in rows:
        have[r.domain, r.lang, r.source] += r.n_tokens
        give[r.domain, r.lang, r.source] = r.leaf_budget
    total = sum(have.values())
    up = lambda c, k: {p: sum(n for q, n in c.items() if q[:k] == p) for p in {q[:k] for q in c}}
    have1, give1, have2, give2 = up(have, 1), up(give, 1), up(have, 2), up(give, 2)
    full = [d for d in have1 if give1[d] > 2 * have1[d] - 20]
    assert full == [("reference",)] and give1["reference",] < mixing.DOMAIN_WEIGHTS["reference"] * total
    assert all(give1[d] > mixing.DOMAIN_WEIGHTS[d[0]] * total for d in have1 if d not in full)
    short = [p for p in have2 if p[:1] not in full and give2[p] > 2 * have2[p] - 20]
    assert short and all(give2[p[0], "en"] > 0.4 * give1[p[:1]] for p in short)


def test_budgets_as_a_table(spark):
    """Many leaves: the table gives what the driver gives."""
    rng = random.Random(4)
    leaves = {(f"d{a}" if a else None, f"l{b}", f"s{c}"): rng.choice([0, 1, 50, 1000]) * rng.randrange(1, 9) for a in range(4) for b in range(3) for c in range(5)}
    w = {p: rng.choice([0.0, 0.5, 1.0, 3.0]) for leaf in leaves for p in (leaf[:1], leaf[:2], leaf)}
    df = spark.createDataFrame([(*k, n) for k, n in leaves.items()], "a string, b string, c string, n long")
    for weights, part in ((w, 0.6), (None, 0.8), (w, 3.0)):
        want = mixing.leaf_budgets(leaves, part * sum(leaves.values()), weights, 2.0, 0.7)
        got = {(r.a, r.b, r.c): r.leaf_budget for r in mixing.budget_table(df, ["a", "b", "c"], part * sum(leaves.values()), weights, 2.0, 0.7).collect()}
        assert got.keys() == want.keys() and all(abs(got[k] - want[k]) <= 1 for k in want)


def test_mix_of_a_hot_leaf(spark, monkeypatch):
    """One leaf with nearly all rows: its prefix ends in a slice that is cut again and again."""
    monkeypatch.setattr(mixing, "BITS", 3)
    monkeypatch.setattr(mixing, "EDGE_ROWS", 2)
    df = spark.range(3000).selectExpr("id as doc_id", "repeat('w ', cast(id % 7 as int)) as text", "'en' as lang", "'src1' as source")
    rows = mixing.plan_mix(df, mixing.corpus_tree(), budget=0.37).collect()
    assert sum(r.n_tokens * r.copies for r in rows) in range(rows[0].leaf_budget - 6, rows[0].leaf_budget + 1)
    monkeypatch.undo()
    assert sorted((r.doc_id, r.copies) for r in mixing.plan_mix(df, mixing.corpus_tree(), budget=0.37).collect()) == sorted((r.doc_id, r.copies) for r in rows)


def test_mix_odd(spark, odd):
    assert mixing.plan_mix(odd, mixing.corpus_tree()).count() == odd.count()
    assert mixing.mix(odd).columns == odd.columns
    assert mixing.mix(odd, budget=1.0, epochs=1.0, weights=None, temperature=1.0).count() == odd.count()
    assert mixing.mix(odd.limit(0)).count() == 0
    assert mixing.plan_mix(odd.limit(0), mixing.corpus_tree()).count() == 0


def check_packed(rows, lengths):
    bins = defaultdict(list)
    for r in rows:
        if r.n_tokens:
            bins[r.seq_id].append(r)
        else:
            assert r.seq_id is None
    assert sorted(bins) == list(range(len(bins)))
    for group in bins.values():
        at = 0
        for r in sorted(group, key=lambda r: r.seq_offset):
            assert r.seq_offset == at
            at += r.n_tokens
        assert {r.seq_length for r in group} == {min(c for c in lengths if c >= at)}
    return bins


def brute_best_fit(sizes, lengths, policy):
    """Bins, one piece at a time: (length opened, length at the end)."""
    bins = []
    for s in sorted(sizes, reverse=True):
        room = [(c - sum(b), i) for i, (c, b) in enumerate(bins) if c - sum(b) >= s]
        if room:
            bins[min(room)[1]][1].append(s)
        else:
            bins.append((policy[[s <= c for c in lengths].index(True)], [s]))
    return [(c, min(x for x in lengths if x >= sum(b))) for c, b in bins]


def test_packing(spark, sf, corpus):
    rows = registry.op8_best_fit_packing(spark, sf).collect()
    bins = check_packed(rows, packing.LENGTHS)
    parts = defaultdict(list)
    for r in rows:
        parts[r.doc_id].append(r)
    for i, t in corpus.items():
        own = sorted(parts[i], key=lambda r: r.piece)
        assert sum(r.n_tokens for r in own) == len(t.encode().split()) and all(r.n_tokens == 2048 for r in own[:-1])
        assert [r.start for r in own] == [2048 * k for k in range(len(own))]
    sizes, cost = [r.n_tokens for r in rows if r.n_tokens], packing.sequence_cost
    totals = {p: sum(cost(end) for _, end in brute_best_fit(sizes, packing.LENGTHS, p)) for p in packing.policies(packing.LENGTHS)}
    total = sum(cost(g[0].seq_length) for g in bins.values())
    assert total == pytest.approx(min(totals.values()), rel=0.01) and total < totals[packing.LENGTHS]  # less than by the smallest that fits
    plan, n, policy, told = packing.best_plan(Counter(sizes))
    assert n == len(bins) and told == pytest.approx(total) and policy != packing.LENGTHS  # longer bins are opened
    entries, n, policy, total = packing.best_plan({300: 7})  # three, three and one piece: the last bin shrinks
    assert policy[0] == 1024 and n == 3 and {e[-1] for e in entries} == {512, 1024} and total < packing.plan_bins({300: 7})[2]


def test_packing_odd(spark, odd):
    rows = packing.pack(odd, (8, 16, 64)).collect()
    check_packed(rows, (8, 16, 64))
    rng = random.Random(9)
    for _ in range(50):
        counts = Counter(rng.randrange(1, 41) for _ in range(rng.randrange(300)))
        policy = rng.choice(list(packing.policies((10, 25, 40))))
        entries, n, total = packing.plan_bins(counts, (10, 25, 40), policy)
        assert total == pytest.approx(sum(packing.sequence_cost(end) for _, end in brute_best_fit(list(counts.elements()), (10, 25, 40), policy)), rel=0.1)
        assert packing.best_plan(counts, (10, 25, 40))[3] <= total
        fill, seen = defaultdict(int), Counter()
        for size, first, many, start, each, offset, length in sorted(entries, key=lambda e: (-e[0], e[1])):
            assert first == seen[size]
            seen[size] += many
            for j in range(many):
                b = start + j // each
                assert fill[b] == offset + j % each * size
                fill[b] += size
                assert fill[b] <= length
        assert seen == counts and len(fill) == n
    many = Counter({7: 90, 30: 11, 55: 20, 90: 3, 130: 9})
    assert packing.best_plan(many, (8, 16, 32, 64, 100, 140))[3] <= packing.plan_bins(many, (8, 16, 32, 64, 100, 140))[2]
    assert packing.pack(odd.limit(0)).count() == 0


def test_quality(spark, sf):
    labels = dict(duckdb.sql(f"SELECT doc_id, quality FROM '{sf}/labels.parquet'").fetchall())
    rows = registry.op9_quality_rules(spark, sf).collect()
    import zlib

    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) and r.predicted == int(r.score >= 0.3) and 0 <= r.score <= 1 for r in rows)
    judged = [(labels[r.doc_id], r.predicted, r.score) for r in rows if r.held_out and r.doc_id in labels]
    assert np.mean([a == b for a, b, _ in judged]) > 0.95
    good = [s for a, _, s in judged if a]
    bad = [s for a, _, s in judged if not a]
    assert np.mean([g > b for g in good for b in bad]) > 0.97


def test_quality_odd(spark, odd, sf):
    labels = spark.createDataFrame([(0, 1, 0), (0, 0, 0), (None, 1, 0), (3, None, 0)], "doc_id long, quality int, toxic int")
    model = quality.train(odd, labels)
    assert not model.rules
    assert quality.score(odd, model).count() == odd.count()
    kept = quality.keep_good(odd, labels)
    assert kept.columns == odd.columns
    assert quality.keep_good(odd.limit(0), labels.limit(0)).count() == 0
    rule = quality.Rule((("x", 1.0, True), ("x", 0.0, False)))
    assert rule.mask(np.array([[0.0], [0.5], [2.0]]), ["x"]).tolist() == [False, True, False]


def test_exact(spark, sf, corpus):
    groups = defaultdict(list)
    for i, t in corpus.items():
        groups[norm(t)].append(i)
    want = sorted((i, min(g), len(g), i == min(g), hashlib.sha256(t.encode()).hexdigest()) for t, g in groups.items() for i in g)
    assert sorted(map(tuple, registry.op10_exact_dedup(spark, sf).collect())) == want


def test_exact_collisions_and_odd_rows(spark, odd):
    """A weak hash sends all texts to two groups; comparing bytes takes them apart."""
    for hash_of in (exact.content_hash, lambda sha: F.when(sha < "8", "a").otherwise("b")):
        rows = exact.exact_groups(odd, hash_of=hash_of).collect()
        groups = defaultdict(list)
        for r in odd.collect():
            groups[norm(r.text)].append(r.doc_id)
        want = []
        for g in groups.values():
            least = min((i for i in g if i is not None), default=None)
            want += [(i, least, len(g), i == least) for i in g]
        order = lambda x: tuple((v is None, v) for v in x)
        assert sorted((tuple(r)[:4] for r in rows), key=order) == sorted(want, key=order)
    assert exact.drop_exact_copies(odd).columns == odd.columns
    assert exact.exact_groups(odd.limit(0)).count() == 0


def test_simhash_odd(spark, odd):
    rows = simhash.near_groups(odd).collect()
    assert len(rows) == odd.count()
    by = {r.doc_id: r for r in rows if r.doc_id is not None}
    assert by[0].fingerprint == "0" * 16 and by[3].component_id == by[4].component_id == 3
    assert simhash.drop_near_copies(odd).columns == odd.columns
    assert simhash.near_groups(odd.limit(0)).count() == 0


def brute_families(texts):
    """Smallest id reachable over pairs with a five-word shingle Jaccard of at least 0.8, all pairs compared; and the pairs."""
    sets = {}
    for i, t in texts.items():
        w = re.findall("[^ \t-\r]+", "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or ""))
        sets[i] = {" ".join(w[j : j + 5]) for j in range(max(1, len(w) - 4))}
    holds = defaultdict(list)
    for i in sorted(sets):
        for s in sets[i]:
            holds[s].append(i)
    pairs, up = [], {i: i for i in sets}
    for a in sorted(sets):
        for b, n in Counter(b for s in sets[a] for b in holds[s] if b > a).items():
            if 5 * n >= 4 * (len(sets[a]) + len(sets[b]) - n):
                pairs.append((a, b))
    for _ in pairs:
        before = dict(up)
        for a, b in pairs:
            up[a] = up[b] = min(up[a], up[b])
        if before == up:
            break
    return up, pairs


def test_near_copies_by_shingles(spark, corpus):
    """Copies with one word in forty changed, far more than four bits away, chains and a large family, against all pairs."""
    rng, texts = random.Random(3), dict(corpus)
    word = lambda: f"w{rng.randrange(5000)}"
    for size in (2, 2, 2, 5, 150):
        base = [word() for _ in range(200)]
        for k in range(size):
            new = list(base)
            for at in rng.sample(range(200), min(k, 1) * 4):
                new[at] = word()
            base = new if size == 5 else base
            texts[10**6 + len(texts)] = " ".join(new)
    want, pairs = brute_families(texts)
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    got = {r._id: r.component_id for r in simhash.near_families(docs).collect()}
    assert got == want
    fps = {i: plain_fingerprint(texts[i]) for p in pairs for i in p}
    assert sum((fps[a] ^ fps[b]).bit_count() > 4 for a, b in pairs) > 100
    assert {r.doc_id for r in simhash.drop_near_copies(docs).collect()} == set(want.values())


def test_near_copies_meet_by_fingerprints(spark, monkeypatch):
    """Pairs at exactly 0.8 of many lengths: all are found by their fingerprints, also when dealt and walked, and none without them."""
    rng, texts = random.Random(8), {}
    word = lambda: f"w{rng.randrange(10**6)}"
    for n in (4, 8, 16, 40, 80, 400) * 20:
        base = [word() for _ in range(n + 4)]
        for more in ([], [word() for _ in range(n // 4)]):
            texts[len(texts)] = " ".join(base + more)
    want, pairs = brute_families(texts)
    assert len(pairs) == 120
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    kept = lambda: {r.doc_id for r in simhash.drop_near_copies(docs).collect()}
    assert kept() == set(want.values())
    monkeypatch.setattr(simhash, "GROUP", 64, raising=False)
    monkeypatch.setattr(simhash, "HOT", 3)
    assert kept() == set(want.values())
    monkeypatch.setattr(simhash, "NEAR_RADIUS", -1, raising=False)
    assert kept() == set(texts)


def test_block_links_by_brute_force(monkeypatch):
    """Components of all pairs that share a block and lie within both bounds, by sweep and by walk."""
    rng = np.random.default_rng(4)
    own = rng.integers(0, 2**64, 600, dtype=np.uint64)
    for i in range(1, 600, 2):  # near ones, some of them farther than the bound
        for b in rng.choice(64, rng.integers(0, 20), replace=False):
            own[i] = own[i - 1] ^ np.uint64(1 << int(b)) if b % 3 else own[i] ^ np.uint64(1 << int(b))
    own[300:] = own[0] ^ np.array([sum(1 << int(b) for b in rng.choice(64, 8, replace=False)) for _ in range(300)], np.uint64)
    wide = own[:, None] ^ rng.integers(0, 2**4, (600, 1), dtype=np.uint64)
    dist = np.bitwise_count(own[:, None] ^ simhash.pivot_set(8))
    near = (np.bitwise_count(own[:, None] ^ own) <= 13) & (np.bitwise_count(wide[:, 0][:, None] ^ wide[:, 0]) <= 12)
    near &= np.any([(own[:, None] ^ own) >> np.uint64(8 * b) & np.uint64(255) == 0 for b in range(8)], axis=0)

    def groups(pairs):
        up = np.arange(600)
        for _ in range(600):
            before = up.copy()
            for x, y in pairs:
                up[x] = up[y] = min(up[x], up[y])
            if (before == up).all():
                return up.tolist()

    want = groups(np.argwhere(near))
    for hot in (4096, 2):
        monkeypatch.setattr(simhash, "HOT", hot)
        found = simhash.block_links(own, wide, dist, 8, list(range(8)), 13, 12)
        assert all(near[x, y] for x, y in found) and groups(found) == want
        assert len(found) == 600 - len(set(want))


def test_pipeline(spark, sf):
    """Each stage against brute force on what it was given."""
    import corpus_pipeline as p

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns = docs.columns
    for name, stage in p.STAGES:
        out = stage(spark, docs, sf).cache()
        before, after = [(r.doc_id, r.text or "") for r in docs.collect()], out.collect()
        if name != "best_fit_packing":
            assert out.columns == columns
        ids = {r.doc_id for r in after}
        if name == "quality_classifier":
            labels = dict(duckdb.sql(f"SELECT doc_id, quality FROM '{sf}/labels.parquet'").fetchall())
            assert np.mean([i in ids for i, _ in before if labels.get(i) == 1]) > 0.98
            assert np.mean([i in ids for i, _ in before if labels.get(i) == 0]) < 0.1
        elif name == "exact_dedup":
            least = {}
            for i, t in before:
                least[norm(t)] = min(i, least.get(norm(t), i))
            assert ids == set(least.values()) and len(after) == len(ids)
        elif name == "simhash_near_dedup":
            assert ids == set(brute_families(dict(before))[0].values())
        elif name == "mix_sources":
            assert ids <= {i for i, _ in before} and max(Counter(r.doc_id for r in after).values()) <= 2
        else:
            check_packed(after, packing.LENGTHS)
        docs = out
    assert p.run(spark, sf).count() == len(after)
