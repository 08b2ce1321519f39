"""A cache of pattern counts that knows what it can answer.

Its summary is a threshold grid: a column says that for every pattern meeting
its thresholds the exact count in each of its datasets is stored.  Counts are
stored before the summary says so.

Small results stay with the driver as Arrow tables; beyond ``memory_rows`` rows
they are Parquet under the shared folder, laid out by dataset.
"""

from __future__ import annotations

import atexit
import json
import re
import shutil
import tempfile
import uuid
from decimal import Decimal

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators.algebra import restrict
from .operators.answer import column_holds, needed_patterns, pivot_counts
from .plans.grid import Conjunct, ThresholdGrid, cell_within, merge, reduce_columns
from .plans.planner import Cells, MineFrequent, Step
from .plans.predicate import least_count
from .plans.share import grid_of_op

STORE = "dataset string, itemset array<int>, cnt long"
MEMORY_ROWS = 500_000


_own: list[str] = []


def shared_folder(spark: SparkSession) -> str:
    """spark.checkpoint.dir; where it is unset, a folder of a session on this machine alone, deleted when it ends."""
    if at := spark.conf.get("spark.checkpoint.dir", None):
        return at
    if not re.match(r"local($|\[)", spark.sparkContext.master):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    if not _own:
        _own.append(tempfile.mkdtemp(prefix="multimine-cache-"))
        atexit.register(shutil.rmtree, _own[0], True)
    return _own[0]


class PatternCache:
    def __init__(self, spark: SparkSession, sizes: dict[str, int], memory_rows: int = MEMORY_ROWS, single_row_only: bool = False, path: str | None = None, keep_negative: bool = False):
        """single_row_only: the summary knows whole datasets only, no restricted steps; keep_negative: counts of rejected candidates stay as well, so that a lower threshold doesn't count them again."""
        self.spark, self.sizes, self.memory_rows, self.single_row_only, self.keep_negative = spark, dict(sizes), memory_rows, single_row_only, keep_negative
        self.rejected: dict[str, dict[tuple[int, ...], int]] = {}
        base = path or shared_folder(spark)
        self.path = f"{base.rstrip('/')}/patterns-{uuid.uuid4().hex}"
        self.counts: dict[str, dict[tuple[int, ...], int]] = {}
        self.files: dict[str, list[str]] = {}
        self.summary = ThresholdGrid((), ())
        self.versions: dict[str, int] = {}
        self.frames: dict[str, DataFrame] = {}

    # -- the three primitives

    def add(self, dataset: str, patterns: DataFrame) -> int:
        """Store (itemset, cnt) rows of a dataset; a stored itemset must have the same count. Returns the rows added."""
        held = self.counts.setdefault(dataset, {})
        self.frames.pop(dataset, None)
        patterns = patterns.select("itemset", "cnt").persist()  # a lazy engine mines once, whether its rows stay here or are written
        try:
            return self._add(dataset, patterns, held)
        finally:
            patterns.unpersist()

    def _add(self, dataset: str, patterns: DataFrame, held: dict[tuple[int, ...], int]) -> int:
        first = patterns.limit(self.memory_rows + 1).toArrow()
        if sum(map(len, self.counts.values())) + first.num_rows <= self.memory_rows:
            for s, c in zip(first["itemset"].to_pylist(), first["cnt"].to_pylist(), strict=True):
                if held.setdefault(tuple(s), c) != c:
                    raise ValueError(f"two counts for {s} in {dataset}")
            return first.num_rows
        at = f"{self.path}/dataset={dataset}/batch={uuid.uuid4().hex}"
        patterns.select("itemset", "cnt").sortWithinPartitions(F.desc("cnt")).write.parquet(at)
        self.files.setdefault(dataset, []).append(at)
        return patterns.count()

    def known(self, dataset: str) -> dict[tuple[int, ...], int] | None:
        """Counts of the dataset's sets that needn't be taken again, frequent or rejected; None unless rejected ones are kept."""
        if not self.keep_negative:
            return None
        out = self.rejected.setdefault(dataset, {})
        out.update(self.counts.get(dataset, {}))
        return out

    def get(self, dataset: str, alpha: Decimal, covered_by: Conjunct | None = None) -> DataFrame:
        """(itemset, cnt) with support ``alpha``; refused if no summary column vouches for it and none is named."""
        alpha = Decimal(str(alpha))
        if covered_by is None and not any(c.thresholds.keys() == {dataset} and c.get(dataset) <= alpha for c in self.summary.columns):
            raise LookupError(f"the cache doesn't hold all patterns of {dataset} at {alpha}")
        return self.rows([dataset]).where(F.col("cnt") >= max(1, least_count(alpha, self.sizes[dataset]))).select("itemset", "cnt")

    def remove(self, dataset: str, alpha: Decimal) -> None:
        """Drop counts below ``alpha``; the summary's cells of the dataset rise to it, so it promises no more than is left."""
        alpha = Decimal(str(alpha))
        least = least_count(alpha, self.sizes[dataset])
        raised = [c if c.get(dataset) is None or c.get(dataset) >= alpha else Conjunct.of(c.thresholds | {dataset: alpha}, c.max_len) for c in self.summary.columns]
        self.summary = ThresholdGrid(self.summary.rows, tuple(dict.fromkeys(raised)))
        self.frames.pop(dataset, None)
        self.counts[dataset] = {s: c for s, c in self.counts.get(dataset, {}).items() if c >= least}
        if self.files.get(dataset):
            kept = self.spark.read.parquet(*self.files[dataset]).where(F.col("cnt") >= least)
            at = f"{self.path}/dataset={dataset}/batch={uuid.uuid4().hex}"
            kept.write.parquet(at)
            self.files[dataset] = [at]

    # -- knowledge

    def record(self, step: Step, patterns: DataFrame) -> int:
        n = self.add(step.dataset, patterns)
        if not self.single_row_only or isinstance(step, MineFrequent):
            self.summary = merge(self.summary, grid_of_op(step))
        return n

    def precolor(self, grid: ThresholdGrid) -> Cells:
        """The cells of a query's grid that the summary contains."""
        return frozenset((j, r) for j, r in grid.cells() if cell_within(grid.columns[j], r, self.summary))

    def answerable(self, grid: ThresholdGrid) -> list[int]:
        """Columns that need no mining."""
        known = self.precolor(grid)
        return [j for j in range(len(grid.columns)) if all((j, r) in known for r, _ in grid.columns[j].cells)]

    def reduce(self) -> None:
        """Drop summary columns that others contain: faster look-ups, the same knowledge."""
        self.summary = reduce_columns(self.summary)

    def invalidate(self, dataset: str) -> None:
        """Forget a dataset whose data has changed."""
        self.counts.pop(dataset, None)
        self.rejected.pop(dataset, None)
        self.files.pop(dataset, None)
        self.frames.pop(dataset, None)
        self.versions[dataset] = self.versions.get(dataset, 0) + 1
        self.summary = ThresholdGrid(self.summary.rows, tuple(c for c in self.summary.columns if c.get(dataset) is None))

    def evict(self, budget_rows: int) -> None:
        """Raise thresholds until at most ``budget_rows`` counts are left; off unless called."""
        while (sizes := {d: n for d in {*self.counts, *self.files} if (n := self.stored(d))}) and sum(sizes.values()) > budget_rows:
            d = max(sizes, key=sizes.get)
            middle = self.rows([d]).select(F.percentile_approx("cnt", 0.5).alias("m")).first().m if self.files.get(d) else sorted(self.counts[d].values())[len(self.counts[d]) // 2]
            self.remove(d, Decimal(middle + 1) / self.sizes[d])

    def stored(self, dataset: str) -> int:
        """Counts that are held for a dataset, in memory and in files."""
        return self.rows([dataset]).count() if self.files.get(dataset) else len(self.counts.get(dataset, {}))

    # -- reading

    def rows(self, datasets) -> DataFrame:
        """(dataset, itemset, cnt) of all that is stored for the datasets."""
        out = None
        for d in datasets:
            frame = self.frames.get(d)
            if frame is None:
                held = self.counts.get(d, {})
                frame = self.spark.createDataFrame(pa.table({"dataset": pa.array([d] * len(held), pa.string()), "itemset": pa.array(list(held), pa.list_(pa.int32())), "cnt": pa.array(list(held.values()), pa.int64())}), STORE)
                if self.files.get(d):
                    stored = self.spark.read.parquet(*self.files[d]).groupBy("itemset").agg(F.max("cnt").alias("cnt"))
                    frame = frame.union(stored.select(F.lit(d).alias("dataset"), "itemset", "cnt"))
                self.frames[d] = frame
            out = frame if out is None else out.union(frame)
        return out if out is not None else self.spark.createDataFrame([], STORE)

    def needed(self, grid: ThresholdGrid, datasets) -> DataFrame:
        """The patterns that meet some column of the grid, a column cnt_<dataset> for each dataset.

        While all counts are in memory the driver picks them and no job runs;
        else the stored rows are pivoted, in one shuffle.
        """
        if any(self.files.get(d) for d in datasets):
            return needed_patterns(self.rows(datasets), ThresholdGrid(tuple(datasets), grid.columns), self.sizes)
        sets = self.matching(grid.columns) if grid.columns else []
        columns = {f"cnt_{d}": pa.array([held.get(s) for s in sets], pa.int64()) for d in datasets for held in [self.counts.get(d, {})]}
        schema = ", ".join(["itemset array<int>", *(f"{c} long" for c in columns)])
        return self.spark.createDataFrame(pa.table({"itemset": pa.array(sets, pa.list_(pa.int32())), **columns}), schema) if sets else self.spark.createDataFrame([], schema)

    def matching(self, within: tuple[Conjunct, ...]) -> list[tuple[int, ...]] | DataFrame:
        """The patterns that meet one of the conjuncts: a list while all is in memory, else a DataFrame."""
        names = sorted({d for c in within for d, _ in c.cells})
        if not any(self.files.get(d) for d in names):
            out: set[tuple[int, ...]] = set()
            for c in within:
                held = [(self.counts.get(d, {}), least_count(t, self.sizes[d])) for d, t in c.cells]
                held.sort(key=lambda x: len(x[0]))
                out.update(s for s in held[0][0] if all(h.get(s, 0) >= least for h, least in held))
            return sorted(out)
        wide = pivot_counts(self.rows(names), names)
        test = None
        for c in within:
            test = column_holds(c, self.sizes) if test is None else test | column_holds(c, self.sizes)
        return wide.where(test).select("itemset")

    # -- persistence

    def save_summary(self) -> str:
        """The summary as JSON, with the versions and sizes of the datasets."""
        return json.dumps({"grid": json.loads(self.summary.to_json()), "versions": self.versions, "sizes": self.sizes})

    def save(self, path: str) -> None:
        """Counts by dataset, then the summary: what it says is stored by the time it is written."""
        for d in {*self.counts, *self.files}:
            self.rows([d]).select("itemset", "cnt").write.mode("overwrite").parquet(f"{path}/counts/dataset={d}")
        self.spark.createDataFrame([(self.save_summary(),)], "summary string").coalesce(1).write.mode("overwrite").text(f"{path}/summary")

    @classmethod
    def load(cls, spark: SparkSession, path: str, versions: dict[str, int] | None = None, **options) -> PatternCache:
        """A saved cache, opened again; datasets whose version isn't the one in ``versions`` are forgotten."""
        said = json.loads(spark.read.text(f"{path}/summary", wholetext=True).first()[0])
        out = cls(spark, said["sizes"], **options)
        out.summary, out.versions = ThresholdGrid.from_json(json.dumps(said["grid"])), dict(said["versions"])
        for d in sorted({r for c in out.summary.columns for r, _ in c.cells}):
            out.add(d, spark.read.parquet(f"{path}/counts/dataset={d}"))
        for d, v in (versions or {}).items():
            if out.versions.get(d, 0) != v:
                out.invalidate(d)
                out.versions[d] = v
        return out


def derive_by_selection(table: DataFrame, column: Conjunct, sizes: dict[str, int]) -> DataFrame:
    """A contained query's needed patterns, from the containing one's, by selection alone."""
    return restrict(table, column.thresholds, sizes)


def derive_from_group(tables: list[DataFrame], grid: ThresholdGrid, sizes: dict[str, int]) -> DataFrame:
    """A query's needed patterns from those of a group that contains its cells: the tables side by side, then its columns."""
    from .operators.algebra import pattern_union

    wide = tables[0]
    for t in tables[1:]:
        wide = pattern_union(wide, t)
    test = None
    for c in grid.columns:
        test = column_holds(c, sizes) if test is None else test | column_holds(c, sizes)
    return wide.where(test).select("itemset", *(f"cnt_{d}" for d in grid.rows))
