"""Functions over item arrays for users' own queries; each has a built-in twin."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf


@pandas_udf(T.LongType())
def popcount_words(words: pd.Series) -> pd.Series:
    """Set bits of an array of 64-bit words."""
    return words.map(lambda w: int(np.bitwise_count(np.asarray(w, np.int64).view(np.uint64)).sum()))


def popcount_words_native(words: str) -> Column:
    return F.aggregate(words, F.lit(0).cast("long"), lambda s, w: s + F.bit_count(w))


@pandas_udf(T.BooleanType())
def subset_of(a: pd.Series, b: pd.Series) -> pd.Series:
    return pd.Series([set(x) <= set(y) for x, y in zip(a, b, strict=True)])


def subset_of_native(a: str, b: str) -> Column:
    return F.size(F.array_except(a, b)) == 0


@pandas_udf(T.ArrayType(T.IntegerType()))
def union_ids(ids: pd.Series) -> list:
    """Sorted union of the lists of a group."""
    return np.unique(np.concatenate([np.asarray(x, np.int32) for x in ids])).tolist()


def subsets_udtf():
    """A table function (items, k) -> itemset: every k-subset once, sorted."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="itemset string")
    class Subsets:
        def eval(self, items: list, k: int) -> Iterator[tuple]:
            for c in combinations(sorted(set(items)), k):
                yield (",".join(c),)

    return Subsets
