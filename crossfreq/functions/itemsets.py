"""Column expressions on itemsets (sorted arrays) and their text form."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

SEPARATOR = "|"


def escape(item: str) -> str:
    """An item as it stands in an itemset's text: the separator and the escape sign get a backslash."""
    return item.replace("\\", "\\\\").replace(SEPARATOR, "\\" + SEPARATOR)


def escape_col(item: Column) -> Column:
    return F.replace(F.replace(item, F.lit("\\"), F.lit("\\\\")), F.lit(SEPARATOR), F.lit("\\" + SEPARATOR))


def itemset_text(labels: Column) -> Column:
    """Sorted labels joined by the separator."""
    return F.array_join(F.transform(F.array_sort(labels), escape_col), SEPARATOR)


def contains_all(items: Column, wanted: Column) -> Column:
    """Whether every element of ``wanted`` is in ``items``."""
    return F.forall(wanted, lambda x: F.array_contains(items, x))


def drop_each(itemset: Column) -> Column:
    """All subsets with one element less, as an array of arrays."""
    return F.transform(F.sequence(F.lit(0), F.size(itemset) - 1), lambda i: F.filter(itemset, lambda x, j: j != i))


def all_subsets(itemset: Column) -> Column:
    """All non-empty subsets, by counting through bit masks; for short itemsets."""
    masks = F.sequence(F.lit(1).cast("long"), F.call_function("shiftleft", F.lit(1).cast("long"), F.size(itemset)) - 1)
    return F.transform(masks, lambda m: F.filter(itemset, lambda x, j: F.call_function("shiftright", m, j).bitwiseAND(F.lit(1)) == 1))
