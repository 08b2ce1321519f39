"""Operations on mined patterns: condensed forms, rules, contrasts, constraints."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .algebra import immediate_subsets


def contains_all(items: Column, wanted: list) -> Column:
    return F.size(F.array_intersect(items, F.array(*map(F.lit, wanted)))) == len(set(wanted))


def contains_any(items: Column, wanted: list) -> Column:
    return F.arrays_overlap(items, F.array(*map(F.lit, wanted)))


def must_contain(patterns: DataFrame, item) -> DataFrame:
    return patterns.where(F.array_contains("itemset", item))


def must_avoid(patterns: DataFrame, item) -> DataFrame:
    return patterns.where(~F.array_contains("itemset", item))


def len_between(patterns: DataFrame, low: int, high: int) -> DataFrame:
    return patterns.where(F.size("itemset").between(low, high))


def weight_at_most(patterns: DataFrame, weights: DataFrame, limit: float) -> DataFrame:
    """Patterns whose items' weights (item, weight) add up to at most ``limit``; every subset of one passes too."""
    sums = patterns.select("itemset", F.explode("itemset").alias("item")).join(weights, "item").groupBy("itemset").agg(F.sum("weight").alias("total"))
    return patterns.join(sums.where(F.col("total") <= limit), "itemset")


def _subsets_with(patterns: DataFrame) -> DataFrame:
    return immediate_subsets(patterns.select("itemset", "cnt")).join(patterns.select("itemset", "cnt"), "itemset").select("subset", F.col("cnt").alias("above"))


def maximal_patterns(patterns: DataFrame) -> DataFrame:
    """Patterns with no frequent superset; one more item is enough to look at."""
    return patterns.join(_subsets_with(patterns).select(F.col("subset").alias("itemset")).distinct(), "itemset", "left_anti")


def closed_patterns(patterns: DataFrame) -> DataFrame:
    """Patterns with no superset of the same count."""
    same = _subsets_with(patterns).groupBy(F.col("subset").alias("itemset")).agg(F.max("above").alias("above"))
    return patterns.join(same, "itemset", "left").where(F.col("above").isNull() | (F.col("above") < F.col("cnt"))).drop("above")


def association_rules(patterns: DataFrame, n: int, min_confidence: float) -> DataFrame:
    """body → head (one item) with confidence and lift."""
    parts = patterns.where(F.size("itemset") > 1).select("itemset", "cnt", F.explode("itemset").alias("head"))
    parts = parts.withColumn("body", F.filter("itemset", lambda x: x != F.col("head")))
    body = patterns.select(F.col("itemset").alias("body"), F.col("cnt").alias("body_cnt"))
    head = patterns.where(F.size("itemset") == 1).select(F.element_at("itemset", 1).alias("head"), F.col("cnt").alias("head_cnt"))
    rules = parts.join(body, "body").join(head, "head")
    return rules.where(F.col("cnt") >= min_confidence * F.col("body_cnt")).select("body", "head", "cnt", "body_cnt", "head_cnt", (F.col("cnt") / F.col("body_cnt")).alias("confidence"), (F.col("cnt") * n / (F.col("body_cnt") * F.col("head_cnt"))).alias("lift"))


def growth_ratio(a: DataFrame, b: DataFrame, n_a: int, n_b: int) -> DataFrame:
    """Support in a over support in b, for patterns of both."""
    both = a.select("itemset", F.col("cnt").alias("cnt_a")).join(b.select("itemset", F.col("cnt").alias("cnt_b")), "itemset")
    return both.withColumn("ratio", F.col("cnt_a") * n_b / (F.col("cnt_b") * n_a))


def pattern_overlap(rows: DataFrame) -> DataFrame:
    """Jaccard similarity of the pattern sets of each two datasets of (dataset, itemset) rows."""
    sizes = rows.groupBy("dataset").agg(F.count("*").alias("n"))
    other = rows.select(F.col("dataset").alias("other"), "itemset")
    both = rows.join(other, "itemset").where("dataset < other").groupBy("dataset", "other").agg(F.count("*").alias("both"))
    return both.join(sizes, "dataset").join(sizes.select(F.col("dataset").alias("other"), F.col("n").alias("m")), "other").select("dataset", "other", "both", (F.col("both") / (F.col("n") + F.col("m") - F.col("both"))).alias("jaccard"))


def top_per_dataset(rows: DataFrame, k: int) -> DataFrame:
    w = Window.partitionBy("dataset").orderBy(F.desc("cnt"), "itemset")
    return rows.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def frequent_sequences(events: DataFrame, share: float, max_len: int) -> DataFrame:
    """Frequent sequences of event types by user, by Spark's own prefix-projected miner; experimental."""
    from pyspark.ml.fpm import PrefixSpan

    lists = events.groupBy("user_id").agg(F.sort_array(F.collect_list(F.struct("ts", "event_id", "event_type"))).alias("e")).select(F.transform("e", lambda x: F.array(x["event_type"])).alias("sequence"))
    return PrefixSpan(minSupport=share, maxPatternLength=max_len, maxLocalProjDBSize=32_000_000).findFrequentSequentialPatterns(lists)
