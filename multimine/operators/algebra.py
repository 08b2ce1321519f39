"""Pattern tables: a column of itemsets and columns of counts, null where a count isn't known."""

from __future__ import annotations

from decimal import Decimal

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.predicate import least_count


def named(patterns: DataFrame, dataset: str) -> DataFrame:
    """An operator's result as a pattern table with the column cnt_<dataset>."""
    return patterns.select("itemset", F.col("cnt").alias(f"cnt_{dataset}"))


def _combine(a: DataFrame, b: DataFrame, how: str) -> DataFrame:
    both = [c for c in a.columns if c != "itemset" and c in b.columns]
    joined = a.join(b.withColumnsRenamed({c: f"{c}__r" for c in both}), "itemset", how)
    joined = joined.withColumns({c: F.coalesce(c, f"{c}__r") for c in both})
    rest = [c for c in b.columns if c not in a.columns]
    return joined.select("itemset", *(c for c in a.columns if c != "itemset"), *rest)


def pattern_intersect(a: DataFrame, b: DataFrame) -> DataFrame:
    """Itemsets in both, with the counts of both."""
    return _combine(a, b, "inner")


def pattern_union(a: DataFrame, b: DataFrame) -> DataFrame:
    """Itemsets in either, with the counts that are known."""
    return _combine(a, b, "full_outer")


def patterns_of(a: DataFrame) -> DataFrame:
    return a.select("itemset")


def restrict(a: DataFrame, thresholds: dict[str, Decimal], sizes: dict[str, int]) -> DataFrame:
    """Rows that meet all thresholds."""
    for d, t in thresholds.items():
        a = a.where(F.col(f"cnt_{d}") >= least_count(Decimal(str(t)), sizes[d]))
    return a


def immediate_subsets(a: DataFrame) -> DataFrame:
    """(itemset, subset) for each item left out of sets of two and more."""
    i = F.posexplode("itemset").alias("i", "x")
    return a.where(F.size("itemset") > 1).select("itemset", i).select("itemset", F.filter("itemset", lambda y: y != F.col("x")).alias("subset"))


def is_down_closed(a: DataFrame) -> bool:
    """Is every subset (by one item) of a member a member?"""
    return immediate_subsets(a).join(a.select(F.col("itemset").alias("subset")), "subset", "left_anti").limit(1).count() == 0
