"""Arrow functions for users, each with a native twin: labels as text, counts of set bits, subsets as a table function."""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql import types as T


@F.pandas_udf(T.StringType())
def label_text(items: pd.Series) -> pd.Series:
    """Sorted labels joined by a bar; native twin: ``itemsets.itemset_text``."""
    return items.map(lambda x: "|".join(sorted(i.replace("\\", "\\\\").replace("|", "\\|") for i in x)))


@F.pandas_udf(T.LongType())
def bits_total(words: pd.Series) -> int:
    """Set bits of all words of a group; native twin: ``sum(bit_count(x))``."""
    return int(np.bitwise_count(words.to_numpy(np.int64).view(np.uint64)).sum())


@F.udtf(returnType=T.StructType([T.StructField("subset", T.ArrayType(T.StringType()))]))
class Subsets:
    """``subsets(items, max_len)``: a row for each non-empty subset; native twin: ``itemsets.all_subsets``."""

    def eval(self, items: list[str], max_len: int):
        for k in range(1, min(len(items), max_len) + 1):
            for c in combinations(items, k):
                yield (list(c),)
