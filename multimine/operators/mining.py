"""Frequent patterns of one dataset, whole or among given patterns.

All engines are exact and give the same rows (itemset, len, cnt).  The usual one
counts candidate arrays on vertical blocks, one scan for each level; candidates
travel to the tasks as one broadcast of checked size, and beyond that size the
native engine takes over, which joins instead.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from decimal import Decimal
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.predicate import least_count
from .encode import BLOCK_ROWS, DatasetRef, kept, to_blocks

PATTERNS = "itemset array<int>, len int, cnt long"
#: Bytes of candidates that may be broadcast.
MAX_BROADCAST_BYTES = 256 << 20
#: Every set that occurs is made from the transactions while these have no more items; 24 where all items fit one integer.
MAX_SUBSET_ITEMS, MAX_MASKED_SUBSET_ITEMS = 12, 24
#: Sets in the making, and transactions they are made of, that a task holds at once.
SUBSET_ROWS = 1 << 20

Levels = list[tuple[np.ndarray, np.ndarray]]  # for each length from 1: sorted item ids (m, k), counts (m,)


class Counters:
    """What the engines have done so far."""

    def __init__(self):
        self.reset()

    def reset(self) -> None:
        self.scans = self.transactions = self.candidates = self.itemsets = 0

    def scan(self, ref: DatasetRef, candidates: int) -> None:
        self.scans += 1
        self.transactions += ref.n
        self.candidates += candidates

    def as_dict(self) -> dict[str, int]:
        return {"scans": self.scans, "transactions": self.transactions, "candidates": self.candidates, "itemsets": self.itemsets}


COUNTERS = Counters()


def to_frame(spark: SparkSession, levels: Levels) -> DataFrame:
    parts = []
    for k, (sets, counts) in enumerate(levels, 1):
        if len(sets):
            flat = pa.array(sets.ravel().astype(np.int32))
            parts.append(pa.table({"itemset": pa.ListArray.from_arrays(pa.array(np.arange(0, k * len(sets) + 1, k, dtype=np.int32)), flat), "len": pa.array(np.full(len(sets), k, np.int32)), "cnt": pa.array(counts.astype(np.int64))}))
    if not parts:
        return spark.createDataFrame([], PATTERNS)
    return spark.createDataFrame(pa.concat_tables(parts), PATTERNS)


def block_matrix(n: int, bits: bytes, items: np.ndarray) -> np.ndarray:
    width = -(-n // 64)
    return np.frombuffer(bits, "<u8").reshape(len(items), width)


def count_in_block(items: np.ndarray, matrix: np.ndarray, candidates: np.ndarray) -> np.ndarray:
    """Transactions of the block that hold each candidate row."""
    out = np.zeros(len(candidates), np.int64)
    at = np.minimum(np.searchsorted(items, candidates), len(items) - 1)
    there = np.flatnonzero((items[at] == candidates).all(axis=1))
    step = max(1, (1 << 20) // max(1, matrix.shape[1]))
    for s in range(0, len(there), step):
        part = at[there[s : s + step]]
        both = matrix[part[:, 0]]
        for j in range(1, part.shape[1]):
            both = both & matrix[part[:, j]]
        out[there[s : s + step]] = np.bitwise_count(both).sum(axis=1)
    return out


def _counting(shared) -> Callable:
    def run(batches):
        groups = shared.value
        totals = [np.zeros(len(c), np.int64) for c in groups]
        for b in batches:
            for n, items, bits in zip(*(b.column(i).to_pylist() for i in range(3)), strict=True):
                ids = np.frombuffer(items, "<i4")
                matrix = block_matrix(n, bits, ids)
                for t, c in zip(totals, groups, strict=True):
                    if len(c):
                        t += count_in_block(ids, matrix, c)
        flat = np.concatenate(totals) if totals else np.zeros(0, np.int64)
        seen = np.flatnonzero(flat)
        yield pa.RecordBatch.from_arrays([pa.array(seen, pa.int64()), pa.array(flat[seen])], names=["candidate", "cnt"])

    return run


def count_candidates(ref: DatasetRef, groups: list[np.ndarray]) -> list[np.ndarray]:
    """Counts of several candidate arrays in one scan: partial sums by task, added up by candidate."""
    size = sum(len(c) for c in groups)
    COUNTERS.scan(ref, size)
    if not size:
        return [np.zeros(0, np.int64) for _ in groups]
    shared = ref.blocks.sparkSession.sparkContext.broadcast(groups)
    rows = ref.blocks.mapInArrow(_counting(shared), "candidate long, cnt long").groupBy("candidate").agg(F.sum("cnt").alias("cnt")).toArrow()
    shared.destroy()
    total = np.zeros(size, np.int64)
    total[rows["candidate"].to_numpy()] = rows["cnt"].to_numpy()
    return np.split(total, np.cumsum([len(c) for c in groups])[:-1])


def item_counts(ref: DatasetRef) -> dict[int, int]:
    """Counts of all items, kept with the dataset."""
    if not ref.histogram and ref.n:
        COUNTERS.scan(ref, 0)

        def run(batches):
            for b in batches:
                for n, items, bits in zip(*(b.column(i).to_pylist() for i in range(3)), strict=True):
                    ids = np.frombuffer(items, "<i4")
                    yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(np.bitwise_count(block_matrix(n, bits, ids)).sum(axis=1).astype(np.int64))], names=["item", "cnt"])

        rows = ref.blocks.mapInArrow(run, "item int, cnt long").groupBy("item").agg(F.sum("cnt").alias("cnt")).toArrow()
        ref.histogram = dict(sorted(zip(rows["item"].to_pylist(), rows["cnt"].to_pylist(), strict=True)))
    return ref.histogram


def next_candidates(frequent: np.ndarray) -> np.ndarray:
    """Sets one longer whose every subset is in ``frequent`` (sorted rows of sorted ids)."""
    m, k = frequent.shape if frequent.size else (0, 1)
    if m < 2:
        return np.zeros((0, k + 1), frequent.dtype)
    order = np.lexsort(frequent.T[::-1])
    rows = frequent[order]
    change = np.flatnonzero(np.any(rows[1:, :-1] != rows[:-1, :-1], axis=1)) + 1 if k > 1 else np.zeros(0, np.int64)
    ends = np.append(change, m)
    stop = np.repeat(ends, np.diff(np.concatenate([[0], ends])))
    fan = stop - np.arange(m) - 1
    left = np.repeat(np.arange(m), fan)
    right = left + 1 + (np.arange(len(left)) - np.repeat(np.cumsum(fan) - fan, fan))
    made = np.concatenate([rows[left], rows[right, -1:]], axis=1)
    if k == 1:
        return made
    width = f"S{4 * k}"
    keys = np.sort(np.ascontiguousarray(rows.astype(">u4")).view(width).ravel())
    fine = np.ones(len(made), bool)
    for drop in range(k - 1):
        sub = np.ascontiguousarray(np.delete(made, drop, axis=1).astype(">u4")).view(width).ravel()
        at = np.minimum(np.searchsorted(keys, sub), len(keys) - 1)
        fine &= keys[at] == sub
    return made[fine]


def fan_out(frequent: np.ndarray) -> int:
    """How many sets ``next_candidates`` would join, before any is made: pairs of rows that agree in all but the last item."""
    m, k = frequent.shape if frequent.size else (0, 1)
    if m < 2:
        return 0
    if k == 1:
        return m * (m - 1) // 2
    _, sizes = np.unique(np.ascontiguousarray(frequent[:, :-1].astype(">u4")).view(f"S{4 * (k - 1)}").ravel(), return_counts=True)
    return int((sizes.astype(np.int64) * (sizes - 1) // 2).sum())


def _fits(frequent: np.ndarray) -> bool:
    """Do the candidates made of ``frequent`` stay within what may be broadcast?"""
    return fan_out(frequent) * 4 * (frequent.shape[1] + 1) <= MAX_BROADCAST_BYTES


def levelwise(ref: DatasetRef, least: int, max_len: int | None = None, known: dict[tuple[int, ...], int] | None = None) -> Levels | None:
    """Levels of sets with ``least`` counts; None once a level's candidates are too many to broadcast.

    known: counts of sets found before, frequent or rejected: these aren't
    counted again, and what is counted now is added to them.
    """
    singles = [(i, c) for i, c in item_counts(ref).items() if c >= least]
    sets, counts = np.array([[i] for i, _ in singles], np.int32).reshape(-1, 1), np.array([c for _, c in singles], np.int64)
    out = [(sets, counts)]
    while len(sets) > 1 and (max_len is None or len(out) < max_len):
        if not _fits(sets):
            return None
        made = next_candidates(sets)
        if not len(made):
            break
        found = count_candidates(ref, [made])[0] if known is None else _count_unknown(ref, made, known)
        keep = found >= least
        sets, counts = made[keep], found[keep]
        out.append((sets, counts))
    return out


def _count_unknown(ref: DatasetRef, made: np.ndarray, known: dict[tuple[int, ...], int]) -> np.ndarray:
    rows = list(map(tuple, made.tolist()))
    new = [i for i, s in enumerate(rows) if s not in known]
    if new:
        for i, c in zip(new, count_candidates(ref, [made[new]])[0].tolist(), strict=True):
            known[rows[i]] = c
    return np.array([known[s] for s in rows], np.int64)


def two_scan(ref: DatasetRef, alpha: Decimal, least: int, max_len: int | None = None) -> DataFrame:
    """Each block is mined alone at the same share, the union of what was found is counted exactly: two scans in all.

    A set that is frequent overall is frequent in some block at the same share.
    The union is broadcast while it is small; beyond that it stays a DataFrame
    and is counted by joins.
    Blocks of few transactions would let every set of a transaction pass, so a
    dataset of few blocks is cut into full ones again.
    """
    share = float(alpha)
    blocks = to_blocks(ref.baskets.coalesce(max(1, ref.n // BLOCK_ROWS))) if ref.n < 64 * BLOCK_ROWS else ref.blocks

    def run(batches):
        for b in batches:
            for n, items, bits in zip(*(b.column(i).to_pylist() for i in range(3)), strict=True):
                ids = np.frombuffer(items, "<i4")
                matrix = block_matrix(n, bits, ids)
                low = max(1, int(np.floor(share * n)))
                sets = ids[np.bitwise_count(matrix).sum(axis=1) >= low][:, None]
                k = 1
                while len(sets):
                    yield pa.RecordBatch.from_arrays([pa.array(list(sets.astype(np.int32)), pa.list_(pa.int32()))], names=["itemset"])
                    if max_len is not None and k >= max_len:
                        break
                    made = next_candidates(sets)
                    sets = made[count_in_block(ids, matrix, made) >= low] if len(made) else made
                    k += 1

    COUNTERS.scan(ref, 0)
    found = blocks.mapInArrow(run, "itemset array<int>").distinct().persist()
    if not fits_driver(found):
        return by_joins(ref, least, max_len, found)
    sets = [tuple(x) for x in found.toArrow()["itemset"].to_pylist()]
    found.unpersist()
    return to_frame(ref.blocks.sparkSession, within_sets(ref, least, sets))


def fits_driver(sets: DataFrame) -> bool:
    """Is the (itemset) frame small enough to be read by the driver and broadcast?"""
    size = sets.agg(F.sum(F.size("itemset").cast("long")).alias("n")).first().n or 0
    return 4 * size <= MAX_BROADCAST_BYTES


def within_sets(ref: DatasetRef, least: int, sets: list[tuple[int, ...]]) -> Levels:
    """Those of ``sets`` that have ``least`` counts, in one scan for all lengths."""
    if not sets:
        return []
    longest = max(map(len, sets))
    groups = [np.array(sorted(s for s in sets if len(s) == k), np.int32).reshape(-1, k) for k in range(1, longest + 1)]
    if sum(g.nbytes for g in groups) > MAX_BROADCAST_BYTES:
        raise MemoryError("the restricting set is too large to broadcast: mine_within joins it")
    counts = count_candidates(ref, groups)
    return [(g[c >= least], c[c >= least]) for g, c in zip(groups, counts, strict=True)]


#: Marks, a byte for each row and item, that a prefix class may take in one task; a larger class is dealt out.
CLASS_BYTES = 1 << 28


def _count_pairs(batches):
    """(a, b, cnt) of the pairs of items of a task's equal transactions (items, n), a <= b; a pair of an item with itself is the item alone."""
    total = np.zeros((0, 0))
    for batch in batches:
        lists = batch.column(0)
        flat, sizes = lists.flatten().to_numpy(), np.diff(lists.offsets.to_numpy())
        width = int(flat.max(initial=-1)) + 1
        if width > len(total):
            total = np.pad(total, (0, width - len(total)))
        marks = np.zeros((len(sizes), len(total)))
        marks[np.repeat(np.arange(len(sizes)), sizes), flat] = 1
        total += (marks * batch.column(1).to_numpy()[:, None]).T @ marks
    a, b = np.nonzero(np.triu(total))
    yield pa.RecordBatch.from_arrays([pa.array(a.astype(np.int32)), pa.array(b.astype(np.int32)), pa.array(total[a, b].astype(np.int64))], names=["a", "b", "cnt"])


def singles_and_pairs(ref: DatasetRef, least: int, max_len: int | None = None) -> Levels | None:
    """The first two levels: of the different transactions, in one scan, where they are known; else as ``levelwise`` has them."""
    longest = 2 if max_len is None else min(2, max_len)
    if ref.equal is None:
        return levelwise(ref, least, longest)
    COUNTERS.scan(ref, 0)
    rows = ref.equal.mapInArrow(_count_pairs, "a int, b int, cnt long").groupBy("a", "b").agg(F.sum("cnt").alias("cnt")).where(F.col("cnt") >= least).toArrow()
    a, b, n = (rows[c].to_numpy() for c in ("a", "b", "cnt"))
    by = np.lexsort((b, a))
    a, b, n = a[by], b[by], n[by]
    levels = [(a[a == b][:, None], n[a == b]), (np.stack([a, b], axis=1)[a != b], n[a != b])]
    return levels[:longest]


def by_classes(ref: DatasetRef, least: int, max_len: int | None, mine: Callable) -> DataFrame:
    """Singles and pairs level by level, longer sets by prefix class: for each frequent item the items behind it that make frequent pairs.

    Equal transactions are one row with their number, and so are equal tails of
    a class.  ``mine(tails, counts, low, max_len)`` gives the sets of a class
    without its first item, two items or more, that ``low`` transactions hold.
    A class beyond CLASS_BYTES is dealt to several tasks; a set that is frequent
    overall is frequent in one of them at the same share, and what they find is
    counted again.
    """
    spark = ref.baskets.sparkSession
    first = singles_and_pairs(ref, least, max_len)
    if first is None:
        return by_joins(ref, least, max_len)
    out = to_frame(spark, first)
    if (max_len is not None and max_len < 3) or len(first) < 2 or not len(first[1][0]):
        return out
    after: dict[int, list[int]] = {}
    for a, b in first[1][0].tolist():
        after.setdefault(a, []).append(b)
    follow = F.broadcast(spark.createDataFrame(list(after.items()), "item int, follow array<int>"))
    equal = ref.baskets.groupBy("items").agg(F.count("*").alias("n")) if ref.equal is None else ref.equal
    tails = equal.select("n", "items", F.posexplode("items").alias("i", "item")).join(follow, "item")
    tails = tails.select("item", F.array_intersect(F.slice("items", F.col("i") + 2, F.greatest(F.size("items"), F.lit(1))), "follow").alias("tail"), "n").where(F.size("tail") > 1)
    tails = kept(tails.groupBy("item", "tail").agg(F.sum("n").alias("n")))
    COUNTERS.scan(ref, 0)
    classes = [(r.item, max(1, -(-r.rows * len(after[r.item]) // CLASS_BYTES)), r.total) for r in tails.groupBy("item").agg(F.count("*").alias("rows"), F.sum("n").alias("total")).collect() if r.total >= least]
    if not classes:
        tails.unpersist()
        return out
    shared = F.broadcast(spark.createDataFrame(classes, "item int, parts long, total long"))
    dealt = tails.join(shared, "item").withColumn("part", F.pmod(F.xxhash64("tail"), F.col("parts")))

    def run(group: pa.Table) -> pa.Table:
        counts = group["n"].to_numpy()
        item, total = group["item"][0].as_py(), group["total"][0].as_py()
        found = mine(group["tail"].to_pylist(), counts, max(1, least * int(counts.sum()) // total), None if max_len is None else max_len - 1)
        return pa.table({"itemset": pa.array([[item, *s] for s, _ in found], pa.list_(pa.int32())), "cnt": pa.array([int(n) for _, n in found], pa.int64())})

    longer = dealt.groupBy("item", "part").applyInArrow(run, "itemset array<int>, cnt long")
    if all(parts == 1 for _, parts, _ in classes):
        longer = kept(longer.select("itemset", F.size("itemset").alias("len"), "cnt"))
        longer.count()
    else:
        found = longer.select("itemset").distinct().persist()
        if fits_driver(found):
            longer = to_frame(spark, within_sets(ref, least, [tuple(x) for x in found.toArrow()["itemset"].to_pylist()]))
        else:  # by_joins walks through the shorter sets as well
            longer = by_joins(ref, least, max_len, found.union(out.select("itemset"))).where("len > 2")
        found.unpersist()
    tails.unpersist()
    return out.union(longer)


def _grown(tails: list[list[int]], counts: np.ndarray, low: int, max_len: int | None) -> list[tuple[tuple[int, ...], int]]:
    """Pattern growth: each frequent item's conditional base, equal tails as one, is grown in turn."""
    found = []

    def extend(have: tuple[int, ...], base: dict[tuple[int, ...], int]) -> None:
        sums: dict[int, int] = {}
        for tail, n in base.items():
            for i in tail:
                sums[i] = sums.get(i, 0) + n
        often = {i for i, n in sums.items() if n >= low}
        if have:
            found.extend(((*have, i), sums[i]) for i in often)
        if not often or max_len is not None and len(have) + 1 >= max_len:
            return
        below: dict[int, dict[tuple[int, ...], int]] = {}
        for tail, n in base.items():
            kept = tuple(i for i in tail if i in often)
            for at in range(len(kept) - 1):
                own = below.setdefault(kept[at], {})
                rest = kept[at + 1 :]
                own[rest] = own.get(rest, 0) + n
        for i in sorted(below):
            extend((*have, i), below.pop(i))

    extend((), {tuple(t): n for t, n in zip(tails, counts.tolist(), strict=True)})
    return found


def grow(ref: DatasetRef, alpha: Decimal, least: int, max_len: int | None = None) -> DataFrame:
    """Parallel pattern growth: the conditional base of each frequent item is grown in a task of its own."""
    return by_classes(ref, least, max_len, _grown)


def by_subsets(ref: DatasetRef, least: int, max_len: int | None = None) -> DataFrame:
    """All subsets of the different transactions, counted: for thresholds that leave next to nothing out."""
    none = F.array(F.array().cast("array<int>"))
    own = F.aggregate("items", none, lambda have, x: F.concat(have, F.transform(have if max_len is None else F.filter(have, lambda s: F.size(s) < max_len), lambda s: F.concat(s, F.array(x)))))
    COUNTERS.scan(ref, 0)
    equal = ref.baskets.groupBy("items").agg(F.count("*").alias("n")) if ref.equal is None else ref.equal
    every = equal.select("n", F.explode(own).alias("itemset")).where(F.size("itemset") > 0)
    return every.groupBy("itemset").agg(F.sum("n").alias("cnt")).where(F.col("cnt") >= least).select("itemset", F.size("itemset").alias("len"), "cnt")


def subset_sums(masks: np.ndarray, counts: np.ndarray, last: int, max_len: int | None = None, bit: int = 63):
    """(sets, counts) of the subsets that keep a transaction's first item; item i is bit 63 - i, ``last`` the last item's bit.

    An item is decided after the other, from ``bit`` down: a row becomes one that
    has it and one that doesn't, and rows that are equal now are added up.  Rows
    are sorted, so those of one decided part lie together; beyond SUBSET_ROWS the
    parts go on one after the other.
    """
    at = lambda b: np.uint64(b)
    by = np.argsort(masks, kind="stable")
    masks, counts = masks[by], counts[by]
    while bit >= last:
        if len(masks) > SUBSET_ROWS and bit < 63:
            decided = masks >> at(bit + 1)
            middle = decided[len(decided) // 2]
            cut = int(np.searchsorted(decided, middle)) or int(np.searchsorted(decided, middle, "right"))
            if cut < len(masks):
                yield from subset_sums(masks[:cut], counts[:cut], last, max_len, bit)
                yield from subset_sums(masks[cut:], counts[cut:], last, max_len, bit)
                return
        one = at(1) << at(bit)
        spare = np.flatnonzero((masks & one != 0) & (masks >= one << at(1))) if bit < 63 else np.zeros(0, np.int64)
        masks, counts = np.concatenate([masks, masks[spare] ^ one]), np.concatenate([counts, counts[spare]])
        by = np.argsort(masks, kind="stable")
        masks, counts = masks[by], counts[by]
        if max_len is not None:
            masks = np.where(np.bitwise_count(masks >> at(bit)) >= max_len, masks >> at(bit) << at(bit), masks)
        first = np.flatnonzero(np.concatenate([[True], masks[1:] != masks[:-1]]))
        masks, counts = masks[first], np.add.reduceat(counts, first)
        bit -= 1
    yield masks, counts


def _summed_subsets(width: int, max_len: int | None) -> Callable:
    """(itemset, cnt) of a task's rows (first item, the items behind it, n): sets that begin with the first item."""
    def sets_of(held: list[tuple[np.ndarray, np.ndarray]]):
        for masks, counts in subset_sums(np.concatenate([m for m, _ in held]), np.concatenate([n for _, n in held]), 64 - width, max_len):
            for s in range(0, len(masks), 1 << 16):
                marks = np.unpackbits(masks[s : s + (1 << 16)].astype(">u8").view(np.uint8).reshape(-1, 8), axis=1)
                offsets = np.concatenate([[0], np.cumsum(marks.sum(axis=1, dtype=np.int64))]).astype(np.int32)
                yield pa.RecordBatch.from_arrays([pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.nonzero(marks)[1].astype(np.int32))), pa.array(counts[s : s + (1 << 16)])], names=["itemset", "cnt"])

    def run(batches):
        held, rows = [], 0
        for b in batches:
            tails = b.column(1)
            sizes = np.diff(tails.offsets.to_numpy())
            masks = np.uint64(1) << (63 - b.column(0).to_numpy()).astype(np.uint64)
            np.bitwise_or.at(masks, np.repeat(np.arange(len(sizes)), sizes), np.uint64(1) << (63 - tails.flatten().to_numpy()).astype(np.uint64))
            held.append((masks, b.column(2).to_numpy()))
            rows += len(masks)
            if rows >= SUBSET_ROWS:
                yield from sets_of(held)
                held, rows = [], 0
        if rows:
            yield from sets_of(held)

    return run


def by_masked_subsets(ref: DatasetRef, least: int, max_len: int | None, width: int, different: int) -> DataFrame:
    """The same where all items are below ``width``, 64 at most: equal rests of transactions are added up item by item, so no row is made for each subset of each.

    A transaction goes to the task of each of its items with the items behind it;
    a class of more than SUBSET_ROWS ``different`` transactions is dealt to several.
    """
    COUNTERS.scan(ref, 0)
    equal = ref.baskets.groupBy("items").agg(F.count("*").alias("n")) if ref.equal is None else ref.equal
    tails = equal.select("n", "items", F.posexplode("items").alias("i", "item"))
    tails = tails.select("item", F.slice("items", F.col("i") + 2, F.greatest(F.size("items"), F.lit(1))).alias("tail"), "n")
    dealt = tails.repartition("item", F.pmod(F.xxhash64("tail"), F.lit(-(-different // SUBSET_ROWS))))
    every = dealt.mapInArrow(_summed_subsets(width, max_len), "itemset array<int>, cnt long")
    return every.groupBy("itemset").agg(F.sum("cnt").alias("cnt")).where(F.col("cnt") >= least).select("itemset", F.size("itemset").alias("len"), "cnt")


def all_subsets(ref: DatasetRef, least: int, max_len: int | None = None) -> DataFrame | None:
    """What occurs, counted by subsets; None where the transactions are too long for that."""
    rows = ref.baskets if ref.equal is None else ref.equal
    r = rows.agg(F.max(F.size("items")).alias("most"), F.max(F.array_max("items")).alias("last"), F.count("*").alias("n")).first()
    if r.most and r.last < 64 and r.most <= MAX_MASKED_SUBSET_ITEMS:
        return by_masked_subsets(ref, least, max_len, r.last + 1, r.n)
    return by_subsets(ref, least, max_len) if (r.most or 0) <= MAX_SUBSET_ITEMS else None


def by_joins(ref: DatasetRef, least: int, max_len: int | None = None, within: DataFrame | None = None, ordered: bool = False) -> DataFrame:
    """DataFrame operations only: prefixes and tails of transactions, extended level by level.

    A row holds a known set of a transaction and the items beyond it; each level
    explodes one item more, keeps what is in ``within`` (or is frequent) and adds up
    with map-side sums.  Stops at an empty level.  ordered: transactions are
    sequences, which may repeat items; each level goes on behind the first place
    of the item.  The rows of a level are kept until the next one has been made.
    """
    def allowed(level: DataFrame, k: int) -> DataFrame:
        return level if within is None else level.join(within.where(F.size("itemset") == k).select("itemset"), "itemset", "left_semi")

    rows = ref.baskets.select(F.array().cast("array<int>").alias("prefix"), F.col("items").alias("tail"))
    levels: list[DataFrame] = []
    k = 0
    while max_len is None or k < max_len:
        k += 1
        if ordered:
            grown = rows.select("prefix", "tail", F.explode(F.array_distinct("tail")).alias("x")).withColumn("i", F.array_position("tail", F.col("x")).cast("int") - 1)
        else:
            grown = rows.select("prefix", "tail", F.posexplode("tail").alias("i", "x"))
        grown = grown.select(F.concat("prefix", F.array("x")).alias("itemset"), F.slice("tail", F.col("i") + 2, F.greatest(F.size("tail"), F.lit(1))).alias("tail"))
        COUNTERS.scan(ref, 0)
        level = allowed(grown.groupBy("itemset").agg(F.count("*").alias("cnt")), k).where(F.col("cnt") >= least).persist()
        if level.limit(1).count() == 0:
            level.unpersist()
            break
        levels.append(level.select("itemset", F.lit(k).alias("len"), "cnt"))
        before, rows = rows, grown.join(level.select("itemset"), "itemset", "left_semi").where(F.size("tail") > 0).select(F.col("itemset").alias("prefix"), "tail").persist()
        rows.count()
        before.unpersist()
    rows.unpersist()
    if not levels:
        return ref.baskets.sparkSession.createDataFrame([], PATTERNS)
    out = levels[0]
    for x in levels[1:]:
        out = out.union(x)
    return out


def by_bitmaps(ref: DatasetRef, least: int, max_len: int | None = None) -> DataFrame:
    """Spark's bitmap functions: one bitmap for each item and bucket of tids; a set's count is the popcount of their AND."""
    spark = ref.baskets.sparkSession
    rows = ref.baskets.select("tid", F.explode("items").alias("item"))
    maps = rows.groupBy("item", F.bitmap_bucket_number("tid").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("tid")).alias("bits")).persist()
    COUNTERS.scan(ref, 0)
    level = maps.groupBy("item").agg(F.sum(F.bitmap_count("bits")).alias("cnt")).where(F.col("cnt") >= least).select(F.array("item").alias("itemset"), F.lit(1).alias("len"), "cnt")
    k, known = 1, level.toArrow()
    out = spark.createDataFrame(known, PATTERNS) if known.num_rows else spark.createDataFrame([], PATTERNS)
    while known.num_rows > 1 and (max_len is None or k < max_len):
        sets = np.array(known["itemset"].to_pylist(), np.int32).reshape(-1, k)
        if not _fits(sets):
            maps.unpersist()
            return by_joins(ref, least, max_len)
        made = next_candidates(sets)
        k += 1
        if not len(made):
            break
        candidates = spark.createDataFrame(pa.table({"itemset": pa.array(list(made), pa.list_(pa.int32()))}), "itemset array<int>")
        parts = candidates.select("itemset", F.explode("itemset").alias("item")).join(maps, "item").groupBy("itemset", "bucket").agg(F.bitmap_and_agg("bits").alias("bits"), F.count("*").alias("n")).where(F.col("n") == k)
        level = parts.groupBy("itemset").agg(F.sum(F.bitmap_count("bits")).alias("cnt")).where(F.col("cnt") >= least).select("itemset", F.lit(k).alias("len"), "cnt")
        COUNTERS.candidates += len(made)
        known = level.toArrow()
        out = out.union(spark.createDataFrame(known, PATTERNS) if known.num_rows else spark.createDataFrame([], PATTERNS))
    maps.unpersist()
    return out


def _depth_first(tails: list[list[int]], counts: np.ndarray, low: int, max_len: int | None) -> list[tuple[tuple[int, ...], int]]:
    """A class as one mark for each row and item; a set's rows are those of the set before it that have the mark."""
    sizes = np.array([len(t) for t in tails])
    items, place = np.unique(np.concatenate([np.array(t, np.int32) for t in tails]), return_inverse=True)
    marks = np.zeros((len(items), len(tails)), bool)
    marks[place, np.repeat(np.arange(len(tails)), sizes)] = True
    found = []

    def extend(have: tuple[int, ...], rows: np.ndarray, weight: np.ndarray, among: np.ndarray) -> None:
        sums = marks[among][:, rows] @ weight
        often = np.flatnonzero(sums >= low)
        for k in often.tolist():
            now = (*have, int(items[among[k]]))
            if have:
                found.append((now, int(sums[k])))
            rest = among[often[often > k]]
            if len(rest) and (max_len is None or len(now) < max_len):
                there = marks[among[k], rows]
                extend(now, rows[there], weight[there], rest)

    extend((), np.arange(len(tails)), counts.astype(np.float64), np.arange(len(items)))
    return found


def by_prefix(ref: DatasetRef, least: int, max_len: int | None = None) -> DataFrame:
    """Prefix classes, depth-first on the marks of their rows."""
    return by_classes(ref, least, max_len, _depth_first)


@dataclass(frozen=True)
class PatternDomain:
    """A kind of patterns that grids, planner, cache and sessions work on: how one dataset is mined, and among known patterns.

    Patterns are arrays of item ids; a pattern's support is no larger than that
    of its part without the last item.
    """

    name: str
    frequent: Callable[..., DataFrame]
    within: Callable[..., DataFrame]


def sequences_frequent(ref: DatasetRef, alpha: Decimal, max_len: int | None = None, engine: str = "joins", known=None) -> DataFrame:
    """(itemset, len, cnt) of the sequences, gaps allowed, that ``alpha`` of the dataset's transactions hold; by prefix projection."""
    return by_joins(ref, max(1, least_count(Decimal(str(alpha)), ref.n)), max_len, ordered=True)


def sequences_within(ref: DatasetRef, alpha: Decimal, within: DataFrame, max_len: int | None = None) -> DataFrame:
    """The members of ``within`` that have support ``alpha``; their prefixes are walked through as well."""
    own = within.select("itemset").distinct()
    closed = own.select(F.explode(F.transform(F.sequence(F.lit(1), F.size("itemset")), lambda k: F.slice("itemset", F.lit(1), k))).alias("itemset")).distinct()
    return by_joins(ref, max(1, least_count(Decimal(str(alpha)), ref.n)), max_len, closed, ordered=True).join(own, "itemset", "left_semi")


ENGINES = ("levelwise", "grow", "vertical", "bitmap", "two_scan", "joins")


def mine_frequent(ref: DatasetRef, alpha: Decimal, max_len: int | None = None, engine: str = "levelwise", known: dict[tuple[int, ...], int] | None = None) -> DataFrame:
    """(itemset, len, cnt) of the sets with support ``alpha`` in the dataset; ``known`` counts spare the levelwise engine some work."""
    alpha = Decimal(str(alpha))
    if not 0 < alpha <= 1:
        raise ValueError(f"support {alpha} isn't in (0, 1]")
    least, spark = max(1, least_count(alpha, ref.n)), ref.blocks.sparkSession
    if not ref.n:
        return spark.createDataFrame([], PATTERNS)
    if engine == "levelwise":
        if least == 1 and known is None and (every := all_subsets(ref, least, max_len)) is not None:
            return every
        levels = levelwise(ref, least, max_len, known)
        return by_joins(ref, least, max_len) if levels is None else to_frame(spark, levels)
    if engine == "two_scan":
        return two_scan(ref, alpha, least, max_len)
    if engine == "grow":
        return grow(ref, alpha, least, max_len)
    return {"vertical": by_prefix, "bitmap": by_bitmaps, "joins": by_joins}[engine](ref, least, max_len)


def mine_within(ref: DatasetRef, alpha: Decimal, within: DataFrame, max_len: int | None = None, engine: str = "count") -> DataFrame:
    """The members of the down-closed ``within`` (itemset) that have support ``alpha``; at 0 all that occur.

    engine: ``count`` counts all members in one scan; ``levelwise`` joins level
    by level and stops at an empty one, for sets too large to broadcast;
    ``filter_after`` mines the dataset whole and then intersects.
    """
    alpha = Decimal(str(alpha))
    least, spark = max(1, least_count(alpha, ref.n)), ref.blocks.sparkSession
    if max_len is not None:
        within = within.where(F.size("itemset") <= max_len)
    if not ref.n:
        return spark.createDataFrame([], PATTERNS)
    if engine == "filter_after":
        if alpha <= 0:
            raise ValueError("mining a whole dataset needs a positive support")
        return mine_frequent(ref, alpha, max_len).join(within.select("itemset").distinct(), "itemset", "left_semi")
    if engine == "count":
        if fits_driver(within):
            sets = {tuple(x) for x in within.select("itemset").toArrow()["itemset"].to_pylist()}
            return to_frame(spark, within_sets(ref, least, sorted(sets)))
    return by_joins(ref, least, max_len, within.select("itemset").distinct())


def subsets(items: tuple, k: int) -> list[tuple]:
    return list(combinations(items, k))


ITEMSETS = PatternDomain("itemsets", mine_frequent, mine_within)
SEQUENCES = PatternDomain("sequences", sequences_frequent, sequences_within)
