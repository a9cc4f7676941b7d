"""Query text over the virtual support relation.

    SELECT F.I, F.A, exact(F.C) FROM Frequency(I, A, B, C) F WHERE (F.A >= 0.1 AND F.B < 0.05) OR NOT F.C < 1/20

``exact(F.C)`` (or ``g(F.C)``) asks for C's count in each row. A comment ``/*+ STRATEGY(name) */`` picks the plan strategy. What is asked of the
itemsets themselves follows: ``HAVING holds(F.I, 'a') AND within(F.I, 'a', 'b') AND without(F.I, 'c') AND length(F.I) >= 2 AND length(F.I) <= 4``,
then ``MAXIMAL``; each part may be left out.
"""

from __future__ import annotations

import re
from fractions import Fraction

from crossfreq.plans.conditions import And, AtLeast, Below, Limits, MineQuery, Not, Or

TOKEN = re.compile(r"\s*(?:(?P<text>'(?:[^']|'')*')|(?P<num>\d+/\d+|\d*\.\d+%?|\d+%?)|(?P<word>[A-Za-z_]\w*)|(?P<sign>>=|<=|<>|!=|[<>=(),.;]))")
HINT = re.compile(r"/\*\+\s*STRATEGY\s*\(\s*(\w+)\s*\)\s*\*/", re.I)


class QuerySyntaxError(ValueError):
    pass


class _Reader:
    def __init__(self, text: str):
        self.tokens: list[tuple[str, str]] = []
        at, text = 0, text.rstrip()
        while at < len(text):
            m = TOKEN.match(text, at)
            if not m:
                raise QuerySyntaxError(f"can't read {text[at : at + 20]!r}")
            self.tokens.append((m.lastgroup, m[m.lastgroup]))
            at = m.end()
        self.at = 0

    def peek(self) -> str:
        return self.tokens[self.at][1].lower() if self.at < len(self.tokens) else ""

    def kind(self) -> str:
        return self.tokens[self.at][0] if self.at < len(self.tokens) else ""

    def take(self, want: str | None = None, kind: str | None = None) -> str:
        if self.at >= len(self.tokens):
            raise QuerySyntaxError(f"the query ends where {want or kind} should follow")
        k, t = self.tokens[self.at]
        if want and t.lower() != want or kind and k != kind:
            raise QuerySyntaxError(f"{t!r} stands where {want or kind} should")
        self.at += 1
        return t

    def accept(self, want: str) -> bool:
        if self.peek() == want:
            self.at += 1
            return True
        return False


def number(text: str) -> Fraction:
    return Fraction(text[:-1]) / 100 if text.endswith("%") else Fraction(text)


def parse_query(sql: str) -> MineQuery:
    """The query of a text; raises ``QuerySyntaxError`` where it can't be read."""
    hint = HINT.search(sql)
    r = _Reader(re.sub(r"/\*.*?\*/|--[^\n]*", " ", sql, flags=re.S))
    r.take("select")
    chosen: list[tuple[bool, str, str]] = []
    while True:
        first = r.take(kind="word")
        if r.accept("("):
            if first.lower() not in ("exact", "g"):
                raise QuerySyntaxError(f"unknown function {first!r}")
            alias = r.take(kind="word")
            r.take(".")
            chosen.append((True, alias, r.take(kind="word")))
            r.take(")")
        else:
            r.take(".")
            chosen.append((False, first, r.take(kind="word")))
        if not r.accept(","):
            break
    r.take("from")
    r.take("frequency")
    r.take("(")
    names = [r.take(kind="word")]
    while r.accept(","):
        names.append(r.take(kind="word"))
    r.take(")")
    r.accept("as")
    alias = r.take(kind="word") if r.kind() == "word" and r.peek() != "where" else "Frequency"
    item, *datasets = names
    if len(set(datasets)) != len(datasets) or not datasets:
        raise QuerySyntaxError("datasets must have different names")

    def dataset() -> str:
        if r.take(kind="word") != alias:
            raise QuerySyntaxError(f"columns must be named {alias}.<dataset>")
        r.take(".")
        name = r.take(kind="word")
        if name not in datasets:
            raise QuerySyntaxError(f"unknown dataset {name!r}")
        return name

    def either():
        parts = [both()]
        while r.accept("or"):
            parts.append(both())
        return parts[0] if len(parts) == 1 else Or(tuple(parts))

    def both():
        parts = [single()]
        while r.accept("and"):
            parts.append(single())
        return parts[0] if len(parts) == 1 else And(tuple(parts))

    def single():
        if r.accept("not"):
            return Not(single())
        if r.accept("("):
            inner = either()
            r.take(")")
            return inner
        if r.kind() == "num":
            value, sign, ds = number(r.take()), r.take(kind="sign"), dataset()
            sign = {"<=": ">=", ">": "<"}.get(sign, "")
        else:
            ds, sign, value = dataset(), r.take(kind="sign"), number(r.take(kind="num"))
        if sign == ">=":
            return AtLeast(ds, value)
        if sign == "<":
            return Below(ds, value)
        raise QuerySyntaxError("a support is compared with >= or < only")

    r.take("where")
    cond = either()
    limits: dict = {"holds": (), "within": None, "without": (), "least": 1, "most": None, "maximal": False}

    def limit() -> None:
        name = r.take(kind="word").lower()
        if name not in ("holds", "within", "without", "length"):
            raise QuerySyntaxError(f"unknown function {name!r}")
        r.take("(")
        if (r.take(kind="word"), r.take("."), r.take(kind="word")) != (alias, ".", item):
            raise QuerySyntaxError(f"{name} is asked of {alias}.{item}")
        texts = []
        while r.accept(","):
            texts.append(r.take(kind="text")[1:-1].replace("''", "'"))
        r.take(")")
        if name == "length":
            sign, n = r.take(kind="sign"), r.take(kind="num")
            if sign not in ("<=", ">=") or not n.isdigit():
                raise QuerySyntaxError("a length is compared with <= or >= and a whole number")
            limits["most" if sign == "<=" else "least"] = int(n)
        elif not texts:
            raise QuerySyntaxError(f"{name} needs items")
        else:
            limits[name] = (*(limits[name] or ()), *texts) if name != "within" or limits[name] is None else tuple(x for x in limits[name] if x in texts)

    if r.accept("having"):
        limit()
        while r.accept("and"):
            limit()
    limits["maximal"] = r.accept("maximal")
    r.accept(";")
    if r.at < len(r.tokens):
        raise QuerySyntaxError(f"{r.peek()!r} is left over")
    for _, a, name in chosen:
        if a != alias or name not in names:
            raise QuerySyntaxError(f"unknown column {a}.{name}")
    return MineQuery(tuple(datasets), cond, frozenset(n for marked, _, n in chosen if marked and n != item), hint[1].lower() if hint else None, Limits(**limits))
