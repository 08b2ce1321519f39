"""The frequency view by brute force: every occurring itemset with its counts."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .answer import pivot_counts


def combinations_of(items: Column, k: int) -> Column:
    """All sorted k-subsets of a sorted array, as arrays."""
    if k == 1:
        return F.transform(items, lambda x: F.array(x))

    def extend(x, i):
        tail = F.slice(items, i + 2, F.greatest(F.size(items), F.lit(1)))
        return F.transform(combinations_of(tail, k - 1), lambda rest: F.concat(F.array(x), rest))

    return F.flatten(F.transform(items, extend))


def occurring(baskets: DataFrame, max_len: int) -> DataFrame:
    """(dataset, itemset, cnt) of all sets of up to ``max_len`` items; sums by map-side aggregation."""
    every = F.concat(*[combinations_of(F.col("items"), k) for k in range(1, max_len + 1)])
    return baskets.select("dataset", F.explode(every).alias("itemset")).groupBy("dataset", "itemset").agg(F.count("*").alias("cnt"))


def frequency_view(baskets: DataFrame, datasets, max_len: int) -> DataFrame:
    """One row for each occurring itemset, a count for each dataset (0 where it doesn't occur)."""
    return pivot_counts(occurring(baskets, max_len), datasets).na.fill(0)
