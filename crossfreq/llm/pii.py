"""Surrogates for personal data: keyed replacements of the same type, script, gender and format.

Found are e-mail addresses, phone, card, bank account and social security numbers, network addresses, and names: after a form of address, and wherever
words of such a name stand again in the same text ("Ms Anna Smith ... Smith said"). Names that no form of address introduces are not found. A
surrogate is drawn from an HMAC of the entity's normal form under a secret key, so an entity gets the same surrogate in each document, however it
is written: phone numbers are compared by digits, e-mails without case, names word by word whatever the form of address. The layout of the original
(punctuation, case, apostrophes, length of digit groups, country code, card issuer and check digit) is kept.

A given name has one gender over the corpus: that of its forms of address, neutral if they disagree. Two different entities of a type could get the
same surrogate, or one that is somebody's real value. All distinct entities are therefore gathered (narrow, pre-aggregated), such surrogates are
found, and all but the least entity of each draw again until none are left. These exceptions, and names whose gender a text alone doesn't tell, go to
the workers as a broadcast, behind a check of their number; if there are more, each text is joined with its own. Everything else is worked
out from the key alone.

Defined results. A null text stays null and has no entities. Texts without entities are unchanged. Overlapping finds: the leftmost, then the
longest counts. Repeated rows get the same text. Other columns are ignored.
"""

from __future__ import annotations

import hashlib
import hmac
import re
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from crossfreq.llm.common import BROADCAST_ROWS, cut, small

EMAIL = re.compile(r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)*\.[A-Za-z]{2,}")
NUMBER = re.compile(
    r"(?<![A-Za-z0-9.])(?:"
    r"(?P<ip>(?:\d{1,3}\.){3}\d{1,3}(?![\d]|\.\d))"
    r"|(?P<social>\d{3}-\d{2}-\d{4})"
    r"|(?P<phone>\+?\d{0,3}[ .-]?\(\d{2,4}\)[ .-]?\d{3,4}[ .-]?\d{3,4}|\+\d{1,3}(?:[ .-]?\d{1,4}){2,6}|\d{3}[ .-]\d{3}[ .-]\d{4})"
    r"|(?P<card>\d{4}(?:[ -]\d{4}){3}|\d{13,19})"
    r")(?![A-Za-z0-9])"
)
BANK = re.compile(r"(?<![A-Za-z0-9])[A-Z]{2}\d{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,4})?(?![A-Za-z0-9])")
#: Forms of address by gender. Fixed values.
FEMALE = ("Mrs", "Ms", "Miss", "Mme", "Mlle", "Madame", "Frau", "Sra", "Señora", "Signora", "г-жа", "κυρία")
MALE = ("Mr", "Mister", "Monsieur", "Herr", "Sr", "Señor", "Signor", "г-н", "κύριος")
NEUTRAL = ("Dr", "Prof")
WORD = r"[^\W\d_a-zа-яα-ω][^\W\d_]*(?:['’][^\W\d_]+)*"
NAME = re.compile(rf"\b(?P<title>{'|'.join(sorted((*FEMALE, *MALE, *NEUTRAL), key=len, reverse=True))})\.? (?P<name>{WORD}(?:[ -]{WORD}){{0,2}})")
BARE = re.compile(rf"(?<![\w'’]){WORD}(?![\w])")
#: Syllables and endings of made-up names, by script. Fixed values.
SYLLABLES = {
    "latin": "ba be bi bo da de di do fa fe ga go ha he ja jo ka ke ki ko la le li lo ma me mi mo na ne ni no pa pe ra re ri ro sa se ta te ti to va ve vi za".split(),
    "cyrillic": "ба бе бо ва ве ви во га го да де ди до за зе ка ке ки ко ла ле ли ло ма ме ми мо на не ни но па пе ра ре ри ро са се та те ти то".split(),
    "greek": "βα βε βο γα γε γο δα δε δι δο θα θε κα κε κι κο λα λε λι λο μα με μι μο να νε νι νο πα πε ρα ρε ρι ρο σα σε τα τε τι το".split(),
}
ENDINGS = {
    "latin": {"given_f": ["na", "lia", "ra"], "given_m": ["n", "rt", "s"], "given": ["y", "ll", "m"], "family": ["ner", "son", "ler", "dt"]},
    "cyrillic": {"given_f": ["на", "ля", "ра"], "given_m": ["н", "р", "с"], "given": ["й", "м"], "family": ["ко", "ук", "ич"]},
    "greek": {"given_f": ["να", "λία", "ρα"], "given_m": ["νος", "ρος"], "given": ["ς", "ν"], "family": ["δης", "πουλος", "κης"]},
}


def script_of(word: str) -> str:
    c = ord(word[0].lower())
    return "cyrillic" if 0x400 <= c < 0x530 else "greek" if 0x370 <= c < 0x400 else "latin"


def bank_check(country: str, account: str) -> str:
    """The two check digits of an international bank account number."""
    return f"{98 - int(''.join(str(int(c, 36)) for c in account + country) + '00') % 97:02d}"


def plain(word: str) -> str:
    """A word of a name in normal form."""
    return word.lower().replace("’", "'")


def names(text: str) -> list[tuple[int, int, str]]:
    """Names after a form of address, and their words where they stand again; kind ``name:<gender of the title>:<g or f for each word>``."""
    titled, roles = [], {}
    for m in NAME.finditer(text):
        words = re.split("[ -]", m["name"])
        if len(words[-1]) < 2:
            continue
        gender = "f" if m["title"] in FEMALE else "m" if m["title"] in MALE else ""
        titled.append((m.start("name"), m.end("name"), f"name:{gender}:{'g' * (len(words) - 1)}f"))
        for w, role in zip(map(plain, words), "g" * (len(words) - 1) + "f", strict=True):
            roles[w] = roles.get(w, "") + role
    if not titled:
        return []
    runs: list[list[tuple[int, int, str]]] = []
    for m in BARE.finditer(text):
        if len(m[0]) > 1 and (w := plain(m[0])) in roles:
            if runs and text[runs[-1][-1][1] : m.start()] in (" ", "-"):
                runs[-1].append((m.start(), m.end(), w))
            else:
                runs.append([(m.start(), m.end(), w)])
    bare = [(r[0][0], r[-1][1], "name::" + "".join(roles[w][0] if len(set(roles[w])) == 1 else "f" if i == len(r) - 1 else "g" for i, (_, _, w) in enumerate(r))) for r in runs]
    inside = lambda s, e: any(a <= s and e <= b for a, b, _ in titled)
    return titled + [x for x in bare if not inside(x[0], x[1])]


def find(text: str) -> list[tuple[int, int, str]]:
    """Start, end and kind (email, ip, social, phone, card, bank, name:...) of the entities of a text."""
    found = [(m.start(), m.end(), "email") for m in EMAIL.finditer(text)] if "@" in text else []
    for m in NUMBER.finditer(text):
        if m.lastgroup != "ip" or all(int(x) < 256 for x in m[0].split(".")):
            found.append((m.start(), m.end(), m.lastgroup))
    found += [(m.start(), m.end(), "bank") for m in BANK.finditer(text) if bank_check(re.sub(" ", "", m[0])[:2], re.sub(" ", "", m[0])[4:]) == re.sub(" ", "", m[0])[2:4]]
    found += names(text)
    out, end = [], 0
    for s, e, kind in sorted(found, key=lambda x: (x[0], -x[1], x[2])):
        if s >= end:
            out.append((s, e, kind))
            end = e
    return out


def units(kind: str, text: str) -> list[tuple[str, str]]:
    """The (type, normal form) units of an entity; each gets a surrogate of its own."""
    if kind == "email":
        local, _, domain = text.lower().partition("@")
        return [("email", f"{local}@{domain}"), ("domain", domain)]
    if kind.startswith("name"):
        return [("given" if role == "g" else "family", plain(w)) for w, role in zip(re.split("[ -]", text), kind.split(":")[2], strict=True)]
    return [(kind, text if kind == "ip" else text.replace(" ", "") if kind == "bank" else re.sub(r"\D", "", text))]


def one_gender(told: set[str]) -> str:
    """The gender of a name by those of its forms of address; neutral if they disagree or tell nothing."""
    return "".join(told & {"f", "m"}) if len(told & {"f", "m"}) == 1 else ""


def genders(text: str, spans: list[tuple[int, int, str]]) -> dict[str, str]:
    """The gender of each given name of a text, as the text alone tells it."""
    told: dict[str, set[str]] = {}
    for s, e, kind in spans:
        if kind.startswith("name"):
            for t, w in units(kind, text[s:e]):
                if t == "given":
                    told.setdefault(w, set()).add(kind.split(":")[1])
    return {w: one_gender(g) for w, g in told.items()}


class Draws:
    """A stream of numbers keyed by type, entity and attempt."""

    def __init__(self, key: bytes, kind: str, value: str, attempt: int):
        self.key, self.seed, self.n, self.pool = key, f"{kind}\0{value}\0{attempt}".encode(), 0, 0
        self.left = 0

    def below(self, most: int) -> int:
        if self.left < 64:
            self.pool = int.from_bytes(hmac.digest(self.key, self.seed + self.n.to_bytes(4, "big"), hashlib.sha256), "big")
            self.n, self.left = self.n + 1, 256
        self.pool, out = divmod(self.pool, most)
        self.left -= most.bit_length()
        return out


def luhn(digits: list[int]) -> int:
    """The check digit that ends a card number."""
    total = sum(d if i % 2 else (2 * d - 9 if d > 4 else 2 * d) for i, d in enumerate(reversed(digits)))
    return -total % 10


def surrogate(key: bytes, kind: str, value: str, attempt: int = 0) -> str:
    """The surrogate of a unit in normal form."""
    while True:
        d = Draws(key, kind, value, attempt)
        if kind in ("email", "domain"):
            local, dot, last = (value.partition("@")[0], "", "") if kind == "email" else value.rpartition(".")
            out = "".join(chr(97 + d.below(26)) if c.isalpha() else str(d.below(10)) if c.isdigit() else c for c in local)
            out += "".join(chr(97 + d.below(26)) for _ in range(attempt // 4)) + dot + last  # short ones run out of others
            same = out == local + dot + last
        elif kind == "ip":
            out = ".".join(str(1 + d.below(254)) for _ in range(4))
            same = out == value
        elif kind == "phone":
            keep = 0 if len(value) <= 10 else 1 if value[0] in "17" else 2  # country code
            out = value[:keep] + "".join(str(2 + d.below(8)) if i == 0 and attempt < 8 else str(d.below(10)) for i in range(len(value) - keep))
            same = out == value
        elif kind == "social":
            out = (str(1 + d.below(8)) if attempt < 8 else str(d.below(10))) + "".join(str(d.below(10)) for _ in range(8))
            same = out == value
        elif kind == "bank":
            body = "".join(chr(65 + d.below(26)) if c.isalpha() else str(d.below(10)) for c in value[4:])
            out = value[:2] + bank_check(value[:2], body) + body
            same = out == value
        elif kind == "card":
            body = [int(value[0])] + [d.below(10) for _ in range(len(value) - 2)]
            check = luhn(body)
            valid = luhn([int(c) for c in value[:-1]]) == int(value[-1])
            out = "".join(map(str, body)) + str(check if valid else (check + 1 + d.below(9)) % 10)
            same = out == value
        else:
            script, (front, mark, own) = script_of(value), value.rpartition("'")
            first = "".join(SYLLABLES[script][d.below(len(SYLLABLES[script]))][0] for _ in front) + mark if len(front) < 3 else ""
            out = first + "".join(SYLLABLES[script][d.below(len(SYLLABLES[script]))] for _ in range(2 + d.below(2) + attempt // 4))
            ends = ENDINGS[script][kind]
            out += ends[d.below(len(ends))]
            same = out == value
        if not same:
            return out
        attempt += 1_000_000


def cased(old: str, new: str) -> str:
    """``new`` in the case of ``old``."""
    if len(old) > 1 and old.isupper():
        return new.upper()
    inner = re.search("['’](.)", old)
    parts = new.split("'")
    return ("’" if "’" in old else "'").join(p.capitalize() if i == 0 or inner and inner[1].isupper() else p for i, p in enumerate(parts))


def fit(kind: str, text: str, made: list[str]) -> str:
    """Write surrogates in the layout of the original."""
    if kind == "email":
        return f"{made[0]}@{made[1]}"
    if kind.startswith("name"):
        words = re.split("([ -])", text)
        for i, m in enumerate(made):
            words[2 * i] = cased(words[2 * i], m)
        return "".join(words)
    if kind == "ip":
        return made[0]
    signs = iter(made[0])
    return re.sub(r"[A-Z0-9]" if kind == "bank" else r"\d", lambda _: next(signs), text)


Exceptions = dict[tuple[str, str], tuple[int, str]]


def typed(kind: str, gender: str) -> str:
    return f"{kind}_{gender}" if kind == "given" and gender else kind


def replace(text: str, key: bytes, exceptions: Exceptions) -> tuple[str, int, str]:
    """The text with surrogates, the number of entities, and their spans in the original as ``kind:start:end``.

    ``exceptions``: attempt and gender of the units that must draw again or whose gender the text doesn't tell.
    """
    parts, end, spans = [], 0, find(text)
    own = genders(text, spans)
    for s, e, kind in spans:
        made = []
        for t, v in units(kind, text[s:e]):
            attempt, gender = exceptions.get((t, v), (0, own.get(v, "")))
            made.append(surrogate(key, typed(t, gender), v, attempt))
        parts += [text[end:s], fit(kind, text[s:e], made)]
        end = e
    return "".join([*parts, text[end:]]), len(spans), ",".join(f"{k.partition(':')[0]}:{s}:{e}" for s, e, k in spans)


def units_of(text: str) -> set[tuple[str, str, str]]:
    """Kind, value and gender of the units of a text."""
    spans = find(text)
    own = genders(text, spans)
    return {(t, v, own.get(v, "") if t == "given" else "") for s, e, k in spans for t, v in units(k, text[s:e])}


def entities(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """Distinct ``kind, value, gender`` units of all texts, ``told``: whether every text with a given name tells its gender."""

    def rows(it: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in it:
            seen = {u for t in pdf["_t"] if t for u in units_of(t)}
            yield pd.DataFrame(sorted(seen), columns=["kind", "value", "gender"])

    found = docs.select(F.col(text_col).cast("string").alias("_t")).where("_t is not null").mapInPandas(rows, "kind string, value string, gender string")
    sure = F.array_remove(F.collect_set("gender"), "")  # at most two
    return found.groupBy("kind", "value").agg(F.when(F.size(sure) == 1, F.get(sure, F.lit(0))).otherwise(F.lit("")).alias("gender"), (F.count_distinct("gender") == 1).alias("told"))


def settle(units_: DataFrame, key: bytes) -> DataFrame:
    """``kind, value, gender, told, attempt`` with the attempts at which surrogates within a kind differ from each other and from real values.

    Surrogates grow longer or draw from all they have, so each round leaves fewer units.
    """

    def draw(it: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in it:
            yield pdf.assign(made=[surrogate(key, typed(k, g), v, a) for k, v, g, a in zip(pdf["kind"], pdf["value"], pdf["gender"], pdf["attempt"], strict=True)])

    schema = "kind string, value string, gender string, told boolean, attempt int, made string"
    columns = ["kind", "value", "gender", "told", "attempt"]
    drawn = cut(units_.withColumn("attempt", F.lit(0)).select(*columns).mapInPandas(draw, schema))
    real = drawn.select("kind", F.col("value").alias("made"))
    while True:
        # the number of a unit among those that share its surrogate; first the one that drew it earliest
        first = drawn.groupBy("kind", "made").agg(F.min(F.struct("attempt", "value")).alias("first"), F.count("*").alias("n")).where("n > 1")
        twice = drawn.join(first, ["kind", "made"]).where("value <> first.value").select(*columns)
        again = twice.unionByName(drawn.join(real, ["kind", "made"], "left_semi").select(*columns)).distinct().withColumn("attempt", F.col("attempt") + 1)
        again = cut(again.mapInPandas(draw, schema))
        if not again.limit(1).count():
            return drawn.drop("made")
        drawn = cut(drawn.join(again.select("kind", "value"), ["kind", "value"], "left_anti").unionByName(again))


def by_text(docs: DataFrame, exceptions: DataFrame, text_col: str = "text") -> DataFrame:
    """``_x, _again``: a text's xxhash64 and those of its own units that are exceptions, as ``attempt, gender, kind, value`` with tabs between."""

    def rows(it: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in it:
            found = [(x, k, v) for x, t in zip(pdf["_x"], pdf["_t"], strict=True) for k, v, _ in units_of(t)]
            yield pd.DataFrame(found, columns=["_x", "kind", "value"])

    texts = docs.select(F.col(text_col).cast("string").alias("_t")).where("_t is not null").select(F.xxhash64("_t").alias("_x"), "_t")
    needed = texts.mapInPandas(rows, "_x long, kind string, value string").distinct()
    return needed.join(exceptions, ["kind", "value"]).groupBy("_x").agg(F.collect_list(F.concat_ws("\t", F.col("attempt").cast("string"), "gender", "kind", "value")).alias("_again"))


def replace_all(docs: DataFrame, key: bytes, id_col: str = "doc_id", text_col: str = "text", most: int = BROADCAST_ROWS) -> DataFrame:
    """``doc_id, n_entities, entity_spans, text`` with surrogates in place of the entities; ``most``: exceptions that may be broadcast."""
    exceptions = cut(settle(entities(docs, text_col), key).where("attempt > 0 OR NOT told").select("kind", "value", "gender", "attempt"))
    found = exceptions.limit(most + 1).collect()
    few = len(found) <= most
    known_ = docs.sparkSession.sparkContext.broadcast({(r["kind"], r["value"]): (r["attempt"], r["gender"]) for r in found} if few else {})
    source = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("_t"))
    kind = dict(source.dtypes)["doc_id"]
    if not few:
        source = source.withColumn("_x", F.xxhash64("_t")).join(small(cut(by_text(docs, exceptions, text_col))), "_x", "left").drop("_x")

    def own(again) -> Exceptions:
        parts = (x.split("\t", 3) for x in again) if again is not None else ()
        return {(k, v): (int(a), g) for a, g, k, v in parts}

    def batches(it: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in it:
            known = [known_.value] * len(pdf) if few else [own(x) for x in pdf["_again"]]
            made = [replace(t, key, a) if t is not None else (None, 0, "") for t, a in zip(pdf["_t"], known, strict=True)]
            yield pd.DataFrame({"doc_id": pdf["doc_id"], "n_entities": [m[1] for m in made], "entity_spans": [m[2] for m in made], "text": [m[0] for m in made]})

    return source.mapInPandas(batches, f"doc_id {kind}, n_entities long, entity_spans string, text string")
