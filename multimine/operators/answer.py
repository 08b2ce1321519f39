"""From stored counts to the answer of a query."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.frontend import MiningQuery
from ..plans.grid import Conjunct, ThresholdGrid
from ..plans.predicate import And, Compare, Not, Or, Predicate, least_count


def condition(p: Predicate, sizes: dict[str, int]) -> Column:
    """The condition over cnt_<dataset> columns; an unknown count reads 0.

    That is right for the rows of a grid's needed patterns: where a lower bound
    holds its count is stored, and an upper bound's count is stored whenever it
    is reached.
    """
    match p:
        case Compare(d, op, t):
            least = least_count(t, sizes[d], op in (">", "<="))
            count = F.coalesce(F.col(f"cnt_{d}"), F.lit(0))
            return count >= least if p.positive else count < least
        case Not(part):
            return ~condition(part, sizes)
        case And(parts):
            return reduce(lambda a, b: a & b, (condition(x, sizes) for x in parts))
        case Or(parts):
            return reduce(lambda a, b: a | b, (condition(x, sizes) for x in parts))
    raise TypeError(p)


def column_holds(c: Conjunct, sizes: dict[str, int]) -> Column:
    return reduce(lambda a, b: a & b, (F.coalesce(F.col(f"cnt_{d}"), F.lit(0)) >= least_count(t, sizes[d]) for d, t in c.cells))


def pivot_counts(rows: DataFrame, datasets) -> DataFrame:
    """(dataset, itemset, cnt) rows as one row for each itemset: one shuffle, whatever the number of datasets."""
    return rows.where(F.col("dataset").isin(list(datasets))).groupBy("itemset").agg(*[F.max(F.when(F.col("dataset") == d, F.col("cnt"))).alias(f"cnt_{d}") for d in datasets])


def needed_patterns(rows: DataFrame, grid: ThresholdGrid, sizes: dict[str, int]) -> DataFrame:
    """The patterns that meet some column of the grid."""
    wide = pivot_counts(rows, grid.rows)
    if not grid.columns:
        return wide.limit(0)
    return wide.where(reduce(lambda a, b: a | b, (column_holds(c, sizes) for c in grid.columns)))


def select_answer(table: DataFrame, query: MiningQuery, sizes: dict[str, int], fill: str = "necessary") -> DataFrame:
    """The rows that meet the query's condition.

    fill ``necessary``: a count is shown if the query's own grid asks for it, so
    the answer is the same whatever plan ran; ``known``: all that is known.
    """
    grid = query.grid()
    if not grid.columns:
        return table.limit(0)
    out = table.where(reduce(lambda a, b: a | b, (column_holds(c, sizes) for c in grid.columns))).where(condition(query.condition, sizes))
    if query.max_len is not None:
        out = out.where(F.size("itemset") <= query.max_len)
    if fill == "known":
        return out
    shown = []
    for d in query.datasets:
        asking = [column_holds(c, sizes) for c in grid.columns if c.get(d) is not None]
        asked = reduce(lambda a, b: a | b, asking) if asking else F.lit(False)
        shown.append(F.when(asked, F.col(f"cnt_{d}")).alias(f"cnt_{d}"))
    return out.select("itemset", *shown)
