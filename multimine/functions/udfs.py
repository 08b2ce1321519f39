"""Functions that can be registered for SQL; each has a native twin."""

from __future__ import annotations

from itertools import combinations

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@F.pandas_udf(T.StringType())
def itemset_key(items: pd.Series) -> pd.Series:
    return items.map(lambda x: "|".join(sorted(x)))


def itemset_key_native(items: Column) -> Column:
    return F.array_join(F.array_sort(items), "|")


@F.udtf(returnType=T.StructType([T.StructField("subset", T.StringType()), T.StructField("size", T.IntegerType())]))
class Subsets:
    """All k-subsets of a list."""

    def eval(self, items: list, k: int):
        for s in combinations(sorted(items or []), k):
            yield "|".join(s), k


@F.pandas_udf(T.DoubleType())
def gini(counts: pd.Series) -> float:
    """Inequality of counts: 0 if all are equal."""
    x = counts.sort_values().to_numpy(dtype=float)
    n = len(x)
    return float((2 * (x * range(1, n + 1)).sum() / (n * x.sum())) - (n + 1) / n) if n and x.sum() else 0.0


def gini_native(df: DataFrame, group: str, count: str) -> DataFrame:
    from pyspark.sql import Window

    ranked = df.withColumn("r", F.row_number().over(Window.partitionBy(group).orderBy(count)))
    sums = ranked.groupBy(group).agg(F.sum(F.col("r") * F.col(count)).alias("a"), F.sum(count).alias("s"), F.count("*").alias("n"))
    return sums.select(group, (2 * F.col("a") / (F.col("n") * F.col("s")) - (F.col("n") + 1) / F.col("n")).alias("gini"))


def register(spark: SparkSession) -> None:
    spark.udf.register("itemset_key", itemset_key)
    spark.udtf.register("subsets", Subsets)
