"""Transactions as sorted item ids, and as vertical blocks of bitmaps.

A block holds some thousands of transactions of one dataset as one bitmap for
each of their items; counting a pattern is an AND and a popcount, and blocks are
about a hundred times smaller than the rows they stand for.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

BLOCK_ROWS = 8192
#: Dictionaries up to this size are kept by the driver; larger ones are joined.
MAX_DRIVER_ITEMS = 200_000
#: Up to so many different items, transactions are gathered as the bits of integers, in place of sets of names.
MAX_MASK_ITEMS = 512
_BLOCK = "n int, items binary, bits binary"


def baskets_from_lines(df: DataFrame, tid: str, columns: list[str]) -> DataFrame:
    """(tid, items): the distinct values of the columns over all rows of a tid."""
    return df.select(F.col(tid).alias("tid"), F.explode(F.array(*[F.col(c).cast("string") for c in columns])).alias("item")).where("item is not null").groupBy("tid").agg(F.sort_array(F.collect_set("item")).alias("items"))


def records_to_items(df: DataFrame, tid: str, columns: list[str]) -> DataFrame:
    """(tid, items): one item attribute=value for each column."""
    return df.select(F.col(tid).alias("tid"), F.array(*[F.concat(F.lit(c + "="), F.coalesce(F.col(c).cast("string"), F.lit("null"))) for c in columns]).alias("items"))


def bin_numeric(column: Column, cuts: list[float]) -> Column:
    """The number of cuts that are no larger; null stays null."""
    out = F.when(column.isNull(), F.lit(None).cast("int"))
    for i, c in enumerate(cuts):
        out = out.when(column < c, i)
    return out.otherwise(len(cuts))


def words_of(column: Column) -> Column:
    return F.array_distinct(F.regexp_extract_all(F.lower(column), F.lit("([a-zà-ÿ]+)")))


def signs_of(column: Column) -> Column:
    return F.transform(column, lambda x, i: F.concat(F.lit("d"), i.cast("string"), F.when(x > 0, "+").otherwise("-")))


def rank_items(counts: DataFrame) -> DataFrame:
    """(item, id, total_cnt) of not too many (item, total_cnt), by one window."""
    return counts.select("item", (F.row_number().over(Window.orderBy(F.desc("total_cnt"), "item")) - 1).cast("int").alias("id"), "total_cnt")


def build_dictionary(rows: DataFrame, max_window: int = MAX_DRIVER_ITEMS) -> DataFrame:
    """(item, id, total_cnt): ids from 0 by descending count, ties by name.

    A dictionary of up to ``max_window`` items is ranked by one window; a larger
    one is range-sorted, and each range numbers its items from the sum of the
    ranges before it, so no task sees all items.
    """
    counts = rows.groupBy("item").agg(F.count("*").alias("total_cnt")).persist()
    size = counts.count()
    if size <= max_window:
        return rank_items(counts)
    ranges = max(2, size // 1_000_000)
    ranked = counts.repartitionByRange(ranges, F.desc("total_cnt"), "item").sortWithinPartitions(F.desc("total_cnt"), "item")
    ranked = ranked.select("item", "total_cnt", F.spark_partition_id().alias("part"), F.monotonically_increasing_id().alias("place")).persist()
    sizes = ranked.groupBy("part").agg(F.count("*").alias("n"), F.min("place").alias("first")).orderBy("part").collect()
    shifts, before = [], 0
    for r in sizes:
        shifts.append((r.part, before - r.first))
        before += r.n
    shift = F.broadcast(rows.sparkSession.createDataFrame(shifts, "part int, shift long"))
    return ranked.join(shift, "part").select("item", (F.col("place") + F.col("shift")).cast("int").alias("id"), "total_cnt")


def encode(rows: DataFrame, dictionary: DataFrame) -> DataFrame:
    """(dataset, tid, items): sorted distinct ids of each transaction."""
    return rows.join(dictionary.select("item", "id"), "item").groupBy("dataset", "tid").agg(F.sort_array(F.collect_set("id")).alias("items"))


def decode(patterns: DataFrame, dictionary: DataFrame, column: str = "itemset") -> DataFrame:
    """Item ids back to a 'a|b' key, items sorted by name."""
    named = patterns.select(F.col(column).alias("__ids"), F.explode(column).alias("id")).distinct().join(dictionary.select("id", "item"), "id")
    keys = named.groupBy("__ids").agg(F.array_join(F.sort_array(F.collect_list("item")), "|").alias("__key"))
    out = patterns.join(keys, F.col(column) == F.col("__ids")).drop("__ids", column)
    return out.withColumnRenamed("__key", column)


def decode_local(column: Column, items: list[str], ordered: bool = False) -> Column:
    """The same, with the dictionary as a literal; for small dictionaries."""
    names = F.array(*map(F.lit, items))
    named = F.transform(column, lambda i: F.element_at(names, i + 1))
    return F.array_join(named if ordered else F.array_sort(named), "|")


def to_blocks(baskets: DataFrame, rows: int = BLOCK_ROWS) -> DataFrame:
    """Vertical blocks of one dataset's (items) rows; map-side only."""

    def build(lists: list[np.ndarray], offsets: list[np.ndarray]):
        flat, sizes = np.concatenate(lists), np.concatenate(offsets)
        row = np.repeat(np.arange(len(sizes)), sizes)
        items, place = np.unique(flat, return_inverse=True)
        bits = np.zeros((len(items), -(-len(sizes) // 64) * 8), np.uint8)
        np.bitwise_or.at(bits, (place, row >> 3), (1 << (row & 7)).astype(np.uint8))
        return pa.RecordBatch.from_arrays([pa.array([len(sizes)], pa.int32()), pa.array([items.astype("<i4").tobytes()], pa.binary()), pa.array([bits.tobytes()], pa.binary())], names=["n", "items", "bits"])

    def run(batches):
        lists, sizes, held = [], [], 0
        for b in batches:
            column = b.column(0)
            flat = column.flatten().to_numpy(zero_copy_only=False)
            n = np.diff(column.offsets.to_numpy())
            at = 0
            while at < len(n):
                take = min(len(n) - at, rows - held)
                start, stop = int(n[:at].sum()), int(n[: at + take].sum())
                lists.append(flat[start:stop])
                sizes.append(n[at : at + take])
                held += take
                at += take
                if held == rows:
                    yield build(lists, sizes)
                    lists, sizes, held = [], [], 0
        if held:
            yield build(lists, sizes)

    return baskets.select("items").mapInArrow(run, _BLOCK)


@dataclass
class DatasetRef:
    """One registered dataset: its encoded transactions, its blocks and its size."""

    name: str
    baskets: DataFrame
    blocks: DataFrame
    n: int
    version: int = 0
    histogram: dict[int, int] = field(default_factory=dict)
    #: (items, n): the different transactions with their number, if they were gathered as masks.
    equal: DataFrame | None = None


def _numbered(items: list[str], ordered: bool):
    """Names of baskets as ids, sorted unless they are in sequence, by a dictionary of at most MAX_DRIVER_ITEMS names that goes with the task."""
    def run(batches):
        names = pa.array(items, pa.string())
        for b in batches:
            lists = b.column(2)
            sizes = np.diff(lists.offsets.to_numpy())
            ids = pa.compute.index_in(lists.flatten().cast(pa.string()), value_set=names).to_numpy(zero_copy_only=False)
            order = np.arange(len(ids)) if ordered else np.lexsort((ids, np.repeat(np.arange(len(sizes)), sizes)))
            offsets = np.concatenate([[0], np.cumsum(sizes)]).astype(np.int32)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.ListArray.from_arrays(pa.array(offsets), pa.array(ids[order].astype(np.int32)))], names=["dataset", "tid", "items"])

    return run


def kept(df: DataFrame) -> DataFrame:
    """``df``, persisted, in as many parts as its size asks for rather than as many as the session shuffles to."""
    conf, name = df.sparkSession.conf, "spark.sql.optimizer.canChangeCachedPlanOutputPartitioning"
    before = conf.get(name, None)
    conf.set(name, "true")
    try:
        return df.persist()
    finally:
        conf.unset(name) if before is None else conf.set(name, before)


def gather_masks(rows: DataFrame, names: list[str]) -> DataFrame:
    """(dataset, tid, m0, m1, ...): a bit of a transaction for each of the ``names`` that it holds, 64 in an integer."""
    words = [f"m{i}" for i in range(-(-len(names) // 64))]
    bit = lambda place: (1 << place) - (1 << 64 if place == 63 else 0)
    table = [(name, *(bit(i % 64) if i // 64 == w else 0 for w in range(len(words)))) for i, name in enumerate(names)]
    bits = F.broadcast(rows.sparkSession.createDataFrame(table, "item string, " + ", ".join(f"{w} long" for w in words)))
    return rows.select("dataset", "tid", F.col("item").cast("string").alias("item")).join(bits, "item").groupBy("dataset", "tid").agg(*(F.bit_or(w).alias(w) for w in words))


def _marks(batch: pa.RecordBatch, first: int, items: int) -> np.ndarray:
    """The masks from column ``first`` on as one mark for each row and item."""
    words = np.stack([batch.column(i).to_numpy() for i in range(first, batch.num_columns)], axis=1).astype("<i8")
    return np.unpackbits(words.view(np.uint8), axis=1, count=items, bitorder="little")


def _mask_totals(items: list[str]):
    """(item, cnt): transactions of a task that hold each item; rows (dataset, n, m0, ...) are equal transactions with their number."""
    def run(batches):
        total = np.zeros(len(items), np.int64)
        for b in batches:
            total += b.column(1).to_numpy() @ _marks(b, 2, len(items))
        yield pa.RecordBatch.from_arrays([pa.array(items, pa.string()), pa.array(total)], names=["item", "cnt"])

    return run


def _unmasked(order: np.ndarray, bits: int):
    """Rows of two columns and masks of so many bits with the masks as sorted ids; ``order``: the bit of each id."""
    def run(batches):
        for b in batches:
            marks = _marks(b, 2, bits)[:, order]
            offsets = np.concatenate([[0], np.cumsum(marks.sum(axis=1, dtype=np.int64))]).astype(np.int32)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.nonzero(marks)[1].astype(np.int32)))], names=[*b.schema.names[:2], "items"])

    return run


class Collection:
    """Datasets over one item dictionary, encoded once and kept: the rows are shuffled once, by transaction, and may repeat."""

    def __init__(self, rows: DataFrame, datasets: list[str] | None = None, order: str | None = None, names: DataFrame | None = None):
        """order: a column that puts a transaction's items in sequence; items may repeat then, and patterns are sequences.
        names: (item), the items of the rows and maybe others, where they can be read without the rows."""
        self.spark, self.ordered = rows.sparkSession, order is not None
        encoded = f"dataset string, tid {rows.schema['tid'].dataType.simpleString()}, items array<int>"
        few = lambda source: sorted(r.item for r in source.where("item is not null").select(F.col("item").cast("string").alias("item")).distinct().limit(MAX_MASK_ITEMS + 1).collect())
        names = [] if order or names is None else few(names)
        if not order and not 0 < len(names) <= MAX_MASK_ITEMS:
            names = few(rows)
        if 0 < len(names) <= MAX_MASK_ITEMS:
            named = kept(gather_masks(rows, names))
            equal = kept(named.groupBy("dataset", *named.columns[2:]).agg(F.count("*").alias("n")).select("dataset", "n", *named.columns[2:]))
            counts = equal.mapInArrow(_mask_totals(names), "item string, cnt long").groupBy("item").agg(F.sum("cnt").alias("total_cnt")).where("total_cnt > 0")
            self.dictionary = rank_items(counts).persist()
            self.items = [r.item for r in self.dictionary.orderBy("id").collect()]
            unmasked = _unmasked(np.array([names.index(x) for x in self.items], int), len(names))
            self.baskets = named.mapInArrow(unmasked, encoded).persist()
            sizes = {r.dataset: r.n for r in equal.groupBy("dataset").agg(F.sum("n").alias("n")).collect()}
            self._register(datasets, sizes, equal.mapInArrow(unmasked, "dataset string, n long, items array<int>"))
            self._held = [named, equal]
            return
        items = F.transform(F.sort_array(F.collect_list(F.struct(F.col(order).alias("at"), "item"))), lambda x: x["item"]) if order else F.collect_set("item")
        named = rows.where("item is not null").groupBy("dataset", "tid").agg(items.alias("items")).persist()
        self.dictionary = build_dictionary(named.select("dataset", "tid", F.explode("items").alias("item"))).persist()
        names = self.dictionary.orderBy("id").select("item").limit(MAX_DRIVER_ITEMS + 1).collect()
        self.items = [r.item for r in names] if len(names) <= MAX_DRIVER_ITEMS else None
        if self.items is not None:
            self.baskets = named.mapInArrow(_numbered(self.items, self.ordered), encoded).persist()
        elif self.ordered:
            raise ValueError(f"sequences over more than {MAX_DRIVER_ITEMS} items")
        else:
            self.baskets = encode(named.select("dataset", "tid", F.explode("items").alias("item")), self.dictionary).persist()
        self._register(datasets, {r.dataset: r.n for r in self.baskets.groupBy("dataset").agg(F.count("*").alias("n")).collect()})
        named.unpersist()

    def _register(self, datasets: list[str] | None, sizes: dict[str, int], equal: DataFrame | None = None) -> None:
        self._held: list[DataFrame] = []
        self.refs: dict[str, DatasetRef] = {}
        for d in datasets or sorted(sizes):
            own = self.baskets.where(F.col("dataset") == d).select("tid", "items")
            self.refs[d] = DatasetRef(d, own, to_blocks(own).persist(), sizes.get(d, 0), equal=None if equal is None else equal.where(F.col("dataset") == d).select("items", "n"))

    @property
    def sizes(self) -> dict[str, int]:
        return {d: r.n for d, r in self.refs.items()}

    def __getitem__(self, name: str) -> DatasetRef:
        return self.refs[name]

    def __contains__(self, name: str) -> bool:
        return name in self.refs

    def decoded(self, patterns: DataFrame) -> DataFrame:
        """``patterns`` with the itemset as a sorted 'a|b' key."""
        if self.items is not None and len(self.items) <= 1500:
            return patterns.withColumn("itemset", decode_local(F.col("itemset"), self.items, self.ordered))
        return decode(patterns, self.dictionary)

    def close(self) -> None:
        for r in self.refs.values():
            r.blocks.unpersist()
        for x in (self.baskets, self.dictionary, *self._held):
            x.unpersist()
