"""The threshold grid: datasets down, columns of positive demands across, and which cells are known already."""

from __future__ import annotations

from dataclasses import dataclass, field
from fractions import Fraction
from math import factorial

Column = dict[str, Fraction]


@dataclass
class ThresholdGrid:
    rows: tuple[str, ...]
    columns: list[Column]
    painted: set[tuple[str, int]] = field(default_factory=set)

    @classmethod
    def of(cls, datasets: tuple[str, ...], columns: list[Column]) -> ThresholdGrid:
        return cls(tuple(d for d in datasets if any(d in c for c in columns)), [dict(c) for c in columns])

    def fresh(self) -> ThresholdGrid:
        return ThresholdGrid(self.rows, self.columns)

    def levels(self, ds: str) -> list[Fraction]:
        """The row's distinct levels, highest first."""
        return sorted({c[ds] for c in self.columns if ds in c}, reverse=True)

    def reached(self, ds: str, alpha: Fraction) -> frozenset[int]:
        """Columns whose cell in the row is at ``alpha`` or above: a result at ``alpha`` serves them by selection."""
        return frozenset(j for j, c in enumerate(self.columns) if ds in c and c[ds] >= alpha)

    def paint_solo(self, ds: str, alpha: Fraction) -> None:
        self.painted |= {(ds, j) for j in self.reached(ds, alpha)}

    def paint_bounded(self, ds: str, alpha: Fraction, columns) -> None:
        self.painted |= {(ds, j) for j in self.reached(ds, alpha) & frozenset(columns)}

    def paint_joint(self, demands: dict[str, Fraction]) -> None:
        """The rectangle of the listed rows and of the columns in which each of them reaches its level."""
        shared = frozenset.intersection(*[self.reached(d, a) for d, a in demands.items()])
        self.painted |= {(d, j) for d in demands for j in shared}

    def open_cells(self) -> list[tuple[str, int]]:
        return [(d, j) for d in self.rows for j, c in enumerate(self.columns) if d in c and (d, j) not in self.painted]

    def known_part(self, j: int) -> Column:
        """The demands of column ``j`` that are painted."""
        return {d: a for d, a in self.columns[j].items() if (d, j) in self.painted}

    def bounding(self, columns) -> dict[int, Column]:
        """A search space for ``columns``: alternatives of painted demands by column; one that another contains is left out."""
        parts = {j: p for j in sorted(columns) if (p := self.known_part(j))}
        weaker = lambda a, b: all(d in b and b[d] >= x for d, x in a.items())  # noqa: E731  every itemset of b is one of a
        return {j: p for j, p in parts.items() if not any(weaker(o, p) and not (weaker(p, o) and j < k) for k, o in parts.items() if k != j)}

    def bound(self, columns) -> list[Column]:
        return list(self.bounding(columns).values())

    def plan_space_bound(self) -> int:
        """An upper bound on the number of plans of independent and bounded calls."""
        pairs = sum(len(self.levels(d)) for d in self.rows)
        return factorial(pairs) * 2**pairs

    def text(self) -> str:
        """A table; painted cells stand in brackets."""
        def cell(d: str, j: int) -> str:
            if d not in self.columns[j]:
                return ""
            v = f"{float(self.columns[j][d]):g}"
            return f"[{v}]" if (d, j) in self.painted else v

        lines = [" | ".join(["", *[str(j + 1) for j in range(len(self.columns))]])]
        return "\n".join([*lines, *[" | ".join([d, *[cell(d, j) for j in range(len(self.columns))]]) for d in self.rows]])
