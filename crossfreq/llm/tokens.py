"""Token counts of a byte-level BPE with a whole-token shortcut.

Which vocabulary strings the tokenizer turns into exactly one token when they stand alone is proved once, on the driver, by running
the pre-tokenizer and the merges on each of them. The proven strings (at most the vocabulary, a fixed size) go to the workers. A worker
cuts texts into pre-tokens, counts the proven ones as one each and runs the merges only for the rest, remembering their counts in a
table of bounded size.

Defined results. A null text has no bytes and no tokens. Texts of any length are cut in a stream. Strings of special tokens inside a
text become that one token, as the library does by default. Repeated rows are counted each. Other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from crossfreq.llm.common import text_of

#: White space of Unicode, as the tokenizer's own pattern engine reads it. Fixed values.
BLANK_RANGES = ((0x09, 0x0D), (0x20, 0x20), (0x85, 0x85), (0xA0, 0xA0), (0x1680, 0x1680), (0x2000, 0x200A), (0x2028, 0x2029), (0x202F, 0x202F), (0x205F, 0x205F), (0x3000, 0x3000))
BLANK = "".join(chr(a) if a == b else f"{chr(a)}-{chr(b)}" for a, b in BLANK_RANGES)
#: Pre-token pattern of the byte-level tokenizer, with white space spelled out. Fixed values.
PIECES = rf"'s|'t|'re|'ve|'m|'ll|'d| ?\p{{L}}+| ?\p{{N}}+| ?[^{BLANK}\p{{L}}\p{{N}}]+|[{BLANK}]+(?![^{BLANK}])|[{BLANK}]+"
MEMO = 400_000
LONG = 1_000_000


def byte_letters() -> dict[int, str]:
    """The printable letter that stands for each byte: itself where printable, else the next free letter from 256 on."""
    own = [*range(ord("!"), ord("~") + 1), *range(ord("¡"), ord("¬") + 1), *range(ord("®"), ord("ÿ") + 1)]
    rest = [b for b in range(256) if b not in own]
    return {b: chr(b) for b in own} | {b: chr(256 + i) for i, b in enumerate(rest)}


def proven_strings(path: str) -> set[str]:
    """Vocabulary strings that are one pre-token and one token when they stand alone."""
    from tokenizers import Tokenizer

    tk, back = Tokenizer.from_file(path), {c: b for b, c in byte_letters().items()}
    cut, proven = regex.compile(PIECES), set()
    for piece in tk.get_vocab(with_added_tokens=False):
        if not all(c in back for c in piece):
            continue
        try:
            text = bytes(back[c] for c in piece).decode()
        except UnicodeDecodeError:
            continue
        if cut.findall(text) == [text] and len(tk.model.tokenize(piece)) == 1 and len(tk.encode(text, add_special_tokens=False).ids) == 1:
            proven.add(text)
    return proven


class Counter:
    """Counts the tokens of texts; one for each worker task."""

    def __init__(self, path: str, proven: set[str]):
        from tokenizers import Tokenizer

        self.model, self.letters = (tk := Tokenizer.from_file(path)).model, byte_letters()
        self.cut = regex.compile(PIECES)
        special = [t.content for t in tk.get_added_tokens_decoder().values()]
        self.special = regex.compile("|".join(regex.escape(s) for s in sorted(special, key=len, reverse=True))) if special else None
        self.proven, self.memo = proven, dict.fromkeys(proven, 1)

    def merged(self, piece: str) -> int:
        if len(self.memo) > len(self.proven) + MEMO:
            self.memo = dict.fromkeys(self.proven, 1)
        n = len(self.model.tokenize("".join([self.letters[b] for b in piece.encode()])))
        if len(piece) < 64:
            self.memo[piece] = n
        return n

    def plain(self, text: str) -> int:
        pieces = self.cut.findall(text) if len(text) < LONG else (m[0] for m in self.cut.finditer(text))
        n = 0
        for p in pieces:
            n += self.memo.get(p) or self.merged(p)
        return n

    def __call__(self, text: str) -> int:
        if self.special is None or not (hits := len(self.special.findall(text))):
            return self.plain(text)
        return hits + sum(self.plain(part) for part in self.special.split(text) if part)


def token_counts(docs: DataFrame, path: str, limit: int = 512, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, n_bytes, n_tokens, over_limit``, one row per row of ``docs``; ``path``: the tokenizer's file on every worker."""
    proven = docs.sparkSession.sparkContext.broadcast(proven_strings(path))

    def batches(it: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        count = Counter(path, proven.value)
        for pdf in it:
            yield pd.DataFrame({"doc_id": pdf["doc_id"], "n_bytes": pdf["n_bytes"], "n_tokens": [count(t) for t in pdf["_t"]]})

    kind = dict(docs.select(F.col(id_col).alias("doc_id")).dtypes)["doc_id"]
    rows = docs.select(F.col(id_col).alias("doc_id"), F.octet_length(text_of(text_col)).cast("long").alias("n_bytes"), text_of(text_col).alias("_t"))
    return rows.mapInPandas(batches, f"doc_id {kind}, n_bytes long, n_tokens long").withColumn("over_limit", F.col("n_tokens") > limit)
