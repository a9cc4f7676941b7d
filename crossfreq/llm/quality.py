"""Quality scores from a sparse rule ensemble that runs as Spark column expressions.

Statistics of each whole text are plain column expressions. On a bounded sample of labelled rows (``max_rows``, documented bound)
shallow boosted trees are grown; every path from a root to a node becomes a conjunctive rule; a lasso logistic regression gives most
rules weight zero; what is left is compiled back into one column expression, so scoring the corpus is a single scan without Python.

Defined results. Null and empty texts get the statistics of an empty text and a score like any other. Rows without id are never
used for training and are not held out. Repeated labels of an id count once (the largest); repeated documents are sampled once.
Without labels of both kinds every score is the mean label (0.5 if there is none). Other columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from crossfreq.llm.common import SPACE, text_of

#: Bound of the training sample, rows.
MAX_ROWS = 6000
#: Trees grown and weight of the lasso's penalty.
TREES, PENALTY = 40, 0.002
KEEP_FROM = 0.3


def statistics(text: Column) -> dict[str, Column]:
    """First layer: counts, each a single pass over the text. Shares of them are in ``FEATURES``."""
    words = F.split(F.trim(F.regexp_replace(text, SPACE, " ")), " ")
    lines = F.split(text, "\n")
    kept = lambda pattern: F.length(F.regexp_replace(text, pattern, ""))
    return {
        "_chars": F.length(text),
        "_solid": kept(SPACE),
        "_upper": kept(r"[^\p{Lu}]+"),
        "_letters": kept(r"[^\p{L}]+"),
        "_digits": kept("[^0-9]+"),
        "_plain": kept(r"""[^\p{L}0-9\x20\x09-\x0D.,;:'"()?-]+"""),
        "_words": F.size(words),
        "_kinds": F.size(F.array_distinct(words)),
        "_lines": F.size(lines),
        "_line_kinds": F.size(F.array_distinct(lines)),
    }


def _share(a: str, b: str) -> Column:
    return F.col(a) / F.greatest(F.col(b), F.lit(1))


FEATURES = {
    "log_chars": lambda: F.log1p(F.col("_chars")),
    "log_words": lambda: F.log1p(F.col("_words")),
    "word_length": lambda: _share("_solid", "_words"),
    "upper_share": lambda: _share("_upper", "_letters"),
    "letter_share": lambda: _share("_letters", "_solid"),
    "digit_share": lambda: _share("_digits", "_solid"),
    "symbol_share": lambda: (F.col("_chars") - F.col("_plain")) / F.greatest(F.col("_solid"), F.lit(1)),
    "distinct_words": lambda: _share("_kinds", "_words"),
    "distinct_lines": lambda: _share("_line_kinds", "_lines"),
    "line_words": lambda: _share("_words", "_lines"),
}


def with_features(df: DataFrame, text_col: str = "text", keep: tuple[str, ...] = ()) -> DataFrame:
    """``keep`` and the feature columns, named ``f_...``."""
    counted = df.select(*keep, text_of(text_col).alias("_text")).select(*keep, *[c.cast("double").alias(k) for k, c in statistics(F.col("_text")).items()])
    return counted.select(*keep, *[c().alias(f"f_{k}") for k, c in FEATURES.items()])


@dataclass(frozen=True)
class Rule:
    """A conjunction of ``feature <= cut`` (low) or ``feature > cut`` conditions."""

    terms: tuple[tuple[str, float, bool], ...]

    def mask(self, x: np.ndarray, names: list[str]) -> np.ndarray:
        out = np.ones(len(x), bool)
        for name, at, low in self.terms:
            v = x[:, names.index(name)]
            out &= (v <= at) if low else (v > at)
        return out

    def column(self) -> Column:
        out = None
        for name, at, low in self.terms:
            c = F.col(f"f_{name}") <= F.lit(at) if low else F.col(f"f_{name}") > F.lit(at)
            out = c if out is None else out & c
        return out


@dataclass
class RuleModel:
    """Intercept and weighted rules."""

    intercept: float
    rules: list[tuple[Rule, float]] = field(default_factory=list)

    def column(self) -> Column:
        z = F.lit(float(self.intercept))
        for rule, weight in self.rules:
            z = z + F.when(rule.column(), F.lit(float(weight))).otherwise(F.lit(0.0))
        return F.lit(1.0) / (F.lit(1.0) + F.exp(-z))

    def scores(self, x: np.ndarray, names: list[str]) -> np.ndarray:
        z = np.full(len(x), self.intercept)
        for rule, weight in self.rules:
            z += weight * rule.mask(x, names)
        return 1 / (1 + np.exp(-z))


def _paths(x: np.ndarray, names: list[str], grad: np.ndarray, hess: np.ndarray, rows: np.ndarray, depth: int, terms: tuple, out: list, leaf_rows: int, grid: int) -> np.ndarray:
    """Grow a regression tree on Newton steps; collect each node's path; return the tree's step for each row."""
    if terms:
        out.append(terms)
    step = np.zeros(len(x))
    step[rows] = -grad[rows].sum() / (hess[rows].sum() + 1.0)
    if depth == 0 or len(rows) < 2 * leaf_rows:
        return step
    total_g, total_h, best = grad[rows].sum(), hess[rows].sum(), (1e-6, None, 0.0)
    for j in range(x.shape[1]):
        v = x[rows, j]
        order = np.argsort(v, kind="stable")
        g, h, s = np.cumsum(grad[rows][order]), np.cumsum(hess[rows][order]), v[order]
        at = np.unique(np.linspace(leaf_rows, len(rows) - leaf_rows, grid).astype(int)) - 1
        at = at[s[at] < s[at + 1]]
        if not len(at):
            continue
        gain = g[at] ** 2 / (h[at] + 1) + (total_g - g[at]) ** 2 / (total_h - h[at] + 1) - total_g**2 / (total_h + 1)
        if gain.max() > best[0]:
            k = at[gain.argmax()]
            best = (gain.max(), j, float((s[k] + s[k + 1]) / 2))
    if best[1] is None:
        return step
    _, j, cut = best
    low = x[rows, j] <= cut
    for side, here in ((True, rows[low]), (False, rows[~low])):
        if len(here):
            step[here] = _paths(x, names, grad, hess, here, depth - 1, (*terms, (names[j], cut, side)), out, leaf_rows, grid)[here]
    return step


def grow_rules(x: np.ndarray, y: np.ndarray, names: list[str], trees: int = TREES, depth: int = 3, rate: float = 0.3, seed: int = 11) -> list[Rule]:
    """Paths of boosted trees, each grown on a seeded half of the rows; repeated paths count once."""
    rng, z, found = np.random.default_rng(seed), np.zeros(len(y)), []
    for _ in range(trees):
        p = 1 / (1 + np.exp(-z))
        rows = np.sort(rng.permutation(len(y))[: max(1, (len(y) + 1) // 2)])
        paths: list = []
        leaf = max(5, len(rows) // 200)
        full = _paths(x, names, p - y, p * (1 - p), rows, depth, (), paths, leaf, 64)
        step = np.zeros(len(y))
        for terms in paths:  # the deepest path that holds a row gives its step
            m = Rule(terms).mask(x, names)
            inside = full[rows][m[rows]]
            step[m] = np.median(inside) if len(inside) else 0.0
        z += rate * step
        found += [Rule(t) for t in paths]
    return list(dict.fromkeys(found))


def lasso_logistic(d: np.ndarray, y: np.ndarray, penalty: float = PENALTY, steps: int = 600) -> tuple[float, np.ndarray]:
    """L1-penalised logistic regression on 0/1 columns by accelerated proximal gradient; the intercept isn't penalised."""
    n, k = d.shape
    d, y = np.asarray(d, np.float32), np.asarray(y, np.float32)
    v0, v = 1.0, np.ones(k, np.float32)
    for _ in range(30):  # largest curvature by power iteration, the intercept as a column of ones
        z = d @ v + np.float32(v0)
        v0, v = float(z.sum()), d.T @ z
        size = float(np.hypot(v0, np.linalg.norm(v))) or 1.0
        v0, v = v0 / size, v / np.float32(size)
    lip = np.float32(max(1e-9, float(np.square(d @ v + np.float32(v0)).sum()) / (4 * n)))
    w0, w = float(np.log((y.mean() + 1e-6) / (1 - y.mean() + 1e-6))), np.zeros(k, np.float32)
    u0, u, t = w0, w.copy(), 1.0
    for _ in range(steps):
        off = (1 / (1 + np.exp(-(d @ u + np.float32(u0)))) - y) / np.float32(n)
        new0, new = u0 - float(off.sum() / lip), u - d.T @ off / lip
        new = np.sign(new) * np.maximum(np.abs(new) - np.float32(penalty) / lip, 0)
        t_new = (1 + np.sqrt(1 + 4 * t * t)) / 2
        pull = (t - 1) / t_new
        u0, u, w0, w, t = new0 + pull * (new0 - w0), new + np.float32(pull) * (new - w), new0, new, t_new
    return w0, w


def fit(x: np.ndarray, y: np.ndarray, names: list[str], trees: int = TREES, penalty: float = PENALTY) -> RuleModel:
    """Rules, weights and compiled model of a sample; a constant where the sample has one class only."""
    if not len(y) or y.min() == y.max():
        mean = float(np.clip(y.mean() if len(y) else 0.5, 1e-3, 1 - 1e-3))
        return RuleModel(float(np.log(mean / (1 - mean))))
    rules = grow_rules(x, y, names, trees)
    if not rules:
        return RuleModel(float(np.log(y.mean() / (1 - y.mean()))))
    intercept, w = lasso_logistic(np.column_stack([r.mask(x, names) for r in rules]), y, penalty)
    return RuleModel(intercept, [(r, float(a)) for r, a in zip(rules, w, strict=True) if abs(a) > 1e-8])


def held_out(id_col: str = "doc_id") -> Column:
    """True for the fifth of the ids that training never sees."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % 5 == 0, F.lit(False))


def train(docs: DataFrame, labels: DataFrame, label: str = "quality", id_col: str = "doc_id", text_col: str = "text", max_rows: int = MAX_ROWS, trees: int = TREES, penalty: float = PENALTY) -> RuleModel:
    """Fit on at most ``max_rows`` labelled rows outside the held-out fifth, taken in the order of a seeded hash of the id."""
    known = labels.where(F.col(label).isNotNull() & F.col(id_col).isNotNull() & ~held_out(id_col)).groupBy(F.col(id_col).alias("_id")).agg(F.max(label).cast("double").alias("_y"))
    sample = known.orderBy(F.xxhash64("_id", F.lit(5)), "_id").limit(max_rows)
    rows = docs.select(F.col(id_col).alias("_id"), text_of(text_col).alias("_raw")).join(F.broadcast(sample), "_id")
    rows = with_features(rows, "_raw", ("_id", "_y")).groupBy("_id", "_y").agg(*[F.min(f"f_{k}").alias(k) for k in FEATURES])
    names = list(FEATURES)
    got = rows.orderBy("_id").toPandas()  # at most max_rows rows of a few numbers
    return fit(got[names].to_numpy(float), got["_y"].to_numpy(float), names, trees, penalty)


def score(docs: DataFrame, model: RuleModel, id_col: str = "doc_id", text_col: str = "text", keep_from: float = KEEP_FROM) -> DataFrame:
    """``doc_id, held_out, score, predicted`` for each row."""
    s = with_features(docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_raw")), "_raw", ("_id",)).select("_id", model.column().alias("_s"))
    return s.select(F.col("_id").alias("doc_id"), held_out("_id").alias("held_out"), F.col("_s").alias("score"), (F.col("_s") >= keep_from).cast("int").alias("predicted"))


def keep_good(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep_from: float = KEEP_FROM) -> DataFrame:
    """Rows of ``docs`` whose score reaches ``keep_from``, all columns as they were."""
    model = train(docs, labels, id_col=id_col, text_col=text_col)
    whole = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row"), F.col(text_col).alias("_raw"))
    # a plain filter would be pushed below the features and repeat their expressions in each rule; exploding none or one row isn't
    kept = F.explode(F.when(model.column() >= keep_from, F.array(F.lit(True)))).alias("_kept")
    return with_features(whole, "_raw", ("_row",)).select("_row", kept).select("_row.*")
