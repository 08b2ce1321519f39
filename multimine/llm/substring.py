"""Removal of word windows that occur more than once, by level-wise doubling.

A window of the full length can repeat only if each shorter window in it does.
So the first level looks at short windows; windows whose short parts repeat are
looked at again at twice the length, and so on, until the full length is
reached or none is left.  At each level one part stands for a window: the one
of smallest hash, which every occurrence of the window agrees on; so a level
counts a small share of all positions.

Counting is done per shard of the hash space over sorted lists of distinct
hashes, one list for each batch of documents, so a passage that a third of all
documents holds is one entry per batch.  Batches get back one bit per entry.
With more data the lists get shorter and more: never more entries than windows.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator
from itertools import compress

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels as K
from .common import BATCH_BYTES, Batches, Scratch, pack_sorted, shard_of, unpack_sorted, unpack_table

WINDOW_WORDS = 35
FIRST_WORDS = 9
#: Bytes of text whose windows one shard of the hash space counts, about.
SHARD_BYTES = 16 << 20


def levels(window: int, first: int) -> list[int]:
    """Window lengths from ``first``, doubling; the last is ``window``."""
    out = []
    while first < window:
        out.append(first)
        first *= 2
    return [*out, window]


def _read(texts: pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """Word hashes of a batch and for each row the number of words before it."""
    hashes, counts = [np.zeros(0, np.uint64)], [np.zeros(1, np.int64)]
    for _, _, data, offs in K.blocks(texts):
        starts, ends, first = K.find_words(data, offs)
        hashes.append(K.word_hashes(data, starts, ends, fold=False))
        counts.append(np.diff(first))
    return np.concatenate(hashes), np.cumsum(np.concatenate(counts))


def _least_parts(parts: np.ndarray, window: int, length: int, able: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each window its smallest part; the places of parts that are the smallest of an able window."""
    if not len(able):
        return parts[:0], np.zeros(0, np.int64)
    span = window - length + 1
    least = K.sliding(np.minimum, parts, span)[: len(able)]
    shown = np.where(able, least, np.uint64(0))
    edge = np.zeros(span - 1, np.uint64)
    reached = K.sliding(np.maximum, np.concatenate([edge, shown, edge]), span)
    return least, np.flatnonzero((parts[: len(reached)] == reached) & (reached != 0))


def _survivors(texts: pa.ChunkedArray, replies: list[tuple[int, int, bytes]], lengths: list[int], shards: int, upto: int) -> Iterator[tuple]:
    """Walk the levels; at ``upto`` stop before its replies are used.

    Returns (entries, counts) of level ``upto``, or with upto beyond the last
    level (word bounds of rows, starts of repeated full windows).
    """
    words, first = _read(texts)
    window = lengths[-1]
    able = K.window_fits(first, window)
    bits: dict[int, dict[int, bytes]] = {}
    for level, shard, b in replies:
        bits.setdefault(level, {})[shard] = b
    for level, length in enumerate(lengths):
        parts = K.window_hashes(words, length)
        if length == window:
            key, places = parts, np.flatnonzero(able)
        else:
            key, places = _least_parts(parts, window, length, able)
        entries, counts = np.unique(parts[places], return_counts=True)
        if level == upto:
            return entries, counts
        if not len(entries):
            able = np.zeros(len(able), bool)
            continue
        which, cuts = K.cuts_of(shard_of(entries, shards))
        known = np.zeros(len(entries), bool)
        told = bits.get(level, {})
        for s, a, z in zip(which.tolist(), cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
            known[a:z] = np.unpackbits(np.frombuffer(told[s], np.uint8), count=z - a).view(bool)
        at = np.minimum(np.searchsorted(entries, key[: len(able)]), len(entries) - 1)
        able = able & known[at] & (entries[at] == key[: len(able)])
    return first, np.flatnonzero(able)


def _asker(lengths: list[int], shards: int, level: int) -> Callable:
    """A batch's entries of one level, as a sorted list for each shard; 'many' marks those that occur twice here already."""

    def ask(batch: int, texts: pa.Table, replies: list[tuple[int, int, bytes]]) -> pa.Table:
        entries, counts = _survivors(texts["text"], replies, lengths, shards, level)
        which, cuts = K.cuts_of(shard_of(entries, shards))
        parts = list(zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True))
        return pa.table({"batch": pa.array([batch] * len(parts), pa.int64()), "shard": pa.array(which.tolist(), pa.int64()), "entries": pa.array([pack_sorted(entries[a:z]) for a, z in parts], pa.binary()),
                         "many": pa.array([np.packbits(counts[a:z] > 1).tobytes() for a, z in parts], pa.binary())})

    return ask


def _first(ask: Callable) -> Callable:
    """The first level: batches ask where they lie."""

    def run(batches):
        for b in batches:
            for number, packed in zip(b["batch"].to_pylist(), b["packed"], strict=True):
                yield from ask(number, unpack_table(packed.as_py()), []).to_batches()

    return run


def _again(ask: Callable) -> Callable:
    def run(held: pa.Table, replies: pa.Table) -> pa.Table:
        if not held.num_rows:
            raise ValueError("replies without a batch")
        return ask(held["batch"][0].as_py(), unpack_table(held["packed"][0].as_py()), _told(replies))

    return run


def _told(replies: pa.Table) -> list[tuple[int, int, bytes]]:
    return list(zip(replies["level"].to_pylist(), replies["shard"].to_pylist(), replies["bits"].to_pylist(), strict=True))


def _counter(level: int) -> Callable:
    def count(asked: pa.Table) -> pa.Table:
        lists = [unpack_sorted(b) for b in asked["entries"].to_pylist()]
        many = np.concatenate([np.unpackbits(np.frombuffer(b, np.uint8), count=len(x)) for b, x in zip(asked["many"].to_pylist(), lists, strict=True)])
        every = np.concatenate(lists)
        order = np.argsort(every, kind="stable")
        ranked = every[order]
        twin = ranked[1:] == ranked[:-1]
        again = np.zeros(len(every), bool)
        again[order[1:][twin]] = True
        again[order[:-1][twin]] = True
        again |= many.view(bool)
        cuts = np.cumsum([0, *map(len, lists)])
        bits = [np.packbits(again[a:b]).tobytes() for a, b in zip(cuts[:-1], cuts[1:], strict=True)]
        return pa.table({"batch": asked["batch"], "level": pa.array([level] * len(bits), pa.int32()), "shard": asked["shard"], "bits": pa.array(bits, pa.binary())})

    return count


def _remover(lengths: list[int], shards: int) -> Callable:
    def remove(held: pa.Table, replies: pa.Table) -> pa.Table:
        texts = unpack_table(held["packed"][0].as_py())
        first, starts = _survivors(texts["text"], _told(replies), lengths, shards, len(lengths))
        gone = K.covered(np.zeros(int(first[-1]), bool), starts, lengths[-1])
        n, removed, kept = np.diff(first), [], []
        for a, b, text in zip(first[:-1].tolist(), first[1:].tolist(), texts["text"].to_pylist(), strict=True):
            cut = gone[a:b]
            removed.append(int(cut.sum()))
            words = (text or "").encode().split()
            kept.append(b" ".join(compress(words, (~cut).tolist()) if removed[-1] else words).decode())
        return pa.table({"doc_id": texts["doc_id"], "n_words": pa.array(n.tolist(), pa.int64()), "n_removed": pa.array(removed, pa.int64()), "kept": pa.array(kept, pa.string())})

    return remove


def remove_repeats(docs: DataFrame, window: int = WINDOW_WORDS, first: int = FIRST_WORDS, batch_bytes: int = BATCH_BYTES) -> DataFrame:
    """doc_id, n_words, n_removed, kept (the words left, joined by one space) for each row of ``docs`` (doc_id, text; other columns are ignored).

    Null texts have no words, texts of fewer words than the window lose none.
    Repeated rows are copies of each other.  An empty table gives no rows.
    Windows are told apart by 64-bit hashes, of a part at each level and of the
    whole at the last, so a window is lost by chance only if all levels collide.
    """
    scratch = Scratch(docs.sparkSession, "substring")
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    dealt = Batches(scratch, texts, batch_bytes)
    lengths, shards = levels(window, first), max(1, math.ceil(dealt.bytes / SHARD_BYTES))
    schema, replies = "batch long, shard long, entries binary, many binary", None
    for level in range(len(lengths)):
        ask = _asker(lengths, shards, level)
        if replies is None:
            asked = dealt.table.select("batch", "packed").mapInArrow(_first(ask), schema)
        else:
            asked = dealt.table.groupBy("batch").cogroup(replies.groupBy("batch")).applyInArrow(_again(ask), schema)
        new = scratch.save(asked.groupBy("shard").applyInArrow(_counter(level), "batch long, level int, shard long, bits binary"), f"replies-{level}")
        replies = new if replies is None else replies.union(new)
    return dealt.table.groupBy("batch").cogroup(replies.groupBy("batch")).applyInArrow(_remover(lengths, shards), "doc_id long, n_words long, n_removed long, kept string")


def digest(removed: DataFrame) -> DataFrame:
    return removed.select("doc_id", "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))
