"""Benchmark passages in training texts, by suffix arrays of the training shards.

Each block of documents is a shard: its suffixes that can match (their words
all occur in the benchmark) are sorted by their first words, and every suffix
of every benchmark item is binary-searched there.  Neighbouring hits on one
diagonal of text and item join to the longest verbatim matches.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels as K
from .common import Scratch

WINDOW_WORDS = 10
#: Bytes of benchmark text that one broadcast index is made of; a larger benchmark is searched in slices.
SLICE_BYTES = 16 << 20


class Suffixes(NamedTuple):
    """Test suffixes, cut to the window: keys in order, the group of items that hold each, where they begin, and the words of all items.

    Items of equal words are one text; a group is a set of texts, so however
    many items share a window, a document refers to one group.
    """

    vocabulary: np.ndarray
    lows: np.ndarray
    highs: np.ndarray
    lengths: np.ndarray
    place_first: np.ndarray
    place: np.ndarray
    group: np.ndarray
    group_names: list[tuple[str, ...]]
    words: np.ndarray
    stop: np.ndarray
    name_at: list[str | None]
    text_first: np.ndarray
    shortest: int
    depth: int


def _keys(ids: np.ndarray, starts: np.ndarray, lengths: np.ndarray, depth: int, fill: int) -> np.ndarray:
    """Sortable keys of the word ids from each start, filled up beyond ``lengths``."""
    at = starts[:, None] + np.arange(depth)
    rows = np.where(np.arange(depth) < lengths[:, None], ids[np.minimum(at, len(ids) - 1)], fill).astype(">u4")
    return np.ascontiguousarray(rows).view(f"S{4 * depth}").ravel()


def index_items(names: list[str | None], texts: list[str | None], window: int = WINDOW_WORDS) -> Suffixes | None:
    """None if no item has a word."""
    data, offs = K.text_buffer(pa.array(texts, pa.large_string()))
    data = K.FOLD[data]
    starts, ends, first = K.find_words(data, offs, K.ALNUM)
    if not len(starts):
        return None
    hashes = K.word_hashes(data, starts, ends, fold=False)
    same: dict[bytes, set] = {}
    for name, a, b in zip(names, first[:-1].tolist(), first[1:].tolist(), strict=True):
        if b > a:
            same.setdefault(hashes[a:b].tobytes(), set()).add(name)
    named = [sorted(x - {None}) for x in same.values()]
    vocabulary, ids = np.unique(np.concatenate([np.frombuffer(x, np.uint64) for x in same]), return_inverse=True)
    ids = ids + 1
    counts = np.array([len(x) // 8 for x in same])
    text_first = np.concatenate([[0], np.cumsum(counts)])
    text = np.repeat(np.arange(len(counts)), counts)
    stop = text_first[text + 1]
    width = np.minimum(window, counts)[text]
    at = np.flatnonzero(np.arange(len(ids)) + width <= stop)
    lengths, text = width[at], text[at]
    lows = _keys(ids, at, lengths, window, 0)
    _, pick, inverse = np.unique(np.rec.fromarrays([lows, lengths]), return_index=True, return_inverse=True)
    order = np.argsort(inverse, kind="stable")
    place_first = np.searchsorted(inverse[order], np.arange(len(pick) + 1))
    groups: dict[bytes, int] = {}
    group = np.array([groups.setdefault(np.unique(text[order[a:b]]).tobytes(), len(groups)) for a, b in zip(place_first[:-1].tolist(), place_first[1:].tolist(), strict=True)])
    group_names = [tuple(n for i in np.frombuffer(g, np.int64).tolist() for n in named[i]) for g in groups]
    return Suffixes(vocabulary, lows[pick], _keys(ids, at[pick], lengths[pick], window, 0xFFFFFFFF), lengths[pick], place_first, at[order], group, group_names, vocabulary[ids - 1], stop,
                    [n[0] if n else None for n in named], text_first, int(lengths.min()), window)


def longest_match(tests: Suffixes, words: np.ndarray, reach: np.ndarray, at: np.ndarray, kinds: np.ndarray) -> tuple[int, int, str | None]:
    """(words, start, item) of the longest verbatim match among the hits at ``at``, the first of them.

    The length is searched by halving: a match of some length holds one of each
    shorter length.  Each test looks at each hit and each place of the windows
    found once, so repetitive texts cost no product of the two.
    """
    places = np.unique(np.concatenate([tests.place[tests.place_first[k] : tests.place_first[k + 1]] for k in np.unique(kinds).tolist()]))
    texts = np.unique(np.searchsorted(tests.text_first, places, "right") - 1)
    sizes = tests.text_first[texts + 1] - tests.text_first[texts]
    shift = np.concatenate([[0], np.cumsum(sizes)])
    own = np.concatenate([tests.words[tests.text_first[t] : tests.text_first[t + 1]] for t in texts.tolist()])
    spot = places - tests.text_first[texts][(which := np.searchsorted(texts, np.searchsorted(tests.text_first, places, "right") - 1))] + shift[which]
    room = tests.stop[places] - places
    at = np.unique(at)
    base, top = int(at[0]), int((at + reach[at]).max())
    here = words[base:top]

    def found(n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        mine, theirs = at[reach[at] >= n], spot[room >= n]
        if not len(mine) or not len(theirs):
            return mine[:0], theirs, theirs
        keys, known = K.window_hashes(here, n)[mine - base], K.window_hashes(own, n)[theirs]
        return mine[np.isin(keys, known)], theirs, known

    low, high = int(tests.lengths[kinds].min()), int(min(reach[at].max(), room.max()))
    while low < high:
        middle = (low + high + 1) // 2
        if len(found(middle)[0]):
            low = middle
        else:
            high = middle - 1
    mine, theirs, known = found(low)
    start = int(mine[0])
    key = K.window_hashes(here[start - base : start - base + low], low)[0]
    text = int(texts[np.searchsorted(shift, theirs[np.flatnonzero(known == key)[0]], "right") - 1])
    return low, start, tests.name_at[text]


def search_block(data: np.ndarray, offs: np.ndarray, tests: Suffixes, longest: bool = True) -> Iterator[tuple[int, list[tuple[int, int]], list[str], tuple[int, int, str | None]]]:
    """For each row: number of words, merged hit spans (start, end in words), names of items found, and the longest match (words, start, item)."""
    data = K.FOLD[data]
    starts, ends, first = K.find_words(data, offs, K.ALNUM)
    h = K.word_hashes(data, starts, ends, fold=False)
    near = np.minimum(np.searchsorted(tests.vocabulary, h), len(tests.vocabulary) - 1)
    ids = np.where(tests.vocabulary[near] == h, near + 1, 0)
    row = K.row_of_word(first)
    stop = first[1:][row] if len(row) else row
    place = np.arange(len(ids))
    # words until the next unknown one or the text's end
    unknown = np.where(ids == 0, place, len(ids))
    reach = np.minimum(np.minimum.accumulate(unknown[::-1])[::-1], stop) - place if len(ids) else place
    able = np.flatnonzero(reach >= tests.shortest)
    hit_at, hit_test = [np.zeros(0, np.int64)] * 2
    if len(able):
        keys = _keys(ids, able, np.minimum(reach[able], tests.depth), tests.depth, 0)
        order = np.argsort(keys, kind="stable")
        suffixes, ranked = able[order], keys[order]
        lo, hi = np.searchsorted(ranked, tests.lows, "left"), np.searchsorted(ranked, tests.highs, "right")
        n = hi - lo
        hit_test = np.repeat(np.arange(len(lo)), n)
        hit_at = suffixes[np.repeat(lo, n) + np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n)]
        by = np.lexsort((hit_test, hit_at))
        hit_at, hit_test = hit_at[by], hit_test[by]
    bounds = np.searchsorted(hit_at, first)
    for r, (a, b) in enumerate(zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True)):
        base, words = int(first[r]), int(first[r + 1] - first[r])
        if a == b:
            yield words, [], [], (0, 0, None)
            continue
        at, kinds = hit_at[a:b] - base, hit_test[a:b]
        mark, wide = np.zeros(words, bool), tests.lengths[kinds]
        for w in np.unique(wide).tolist():
            mark = K.covered(mark, at[wide == w], w)
        edge = np.flatnonzero(np.diff(np.concatenate([[0], mark.view(np.int8), [0]])))
        found = sorted({n for g in np.unique(tests.group[kinds]).tolist() for n in tests.group_names[g]})
        best = longest_match(tests, h[base : base + words], reach[base : base + words], at, kinds) if longest else (0, 0, None)
        yield words, list(zip(edge[::2].tolist(), edge[1::2].tolist(), strict=True)), found, best


_SPANS = pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())]))
_LONGEST = pa.struct([("words", pa.int32()), ("start", pa.int32()), ("item_id", pa.string())])


def _searcher(tests, prefix: str = "", longest: bool = True):
    fresh = [prefix + x for x in ("n_words", "spans", "items", "longest")]

    def run(batches):
        index = tests.value if tests is not None else None
        for batch in batches:
            words, spans, items, best = [], [], [], []
            for _, _, data, offs in K.blocks(batch.column(batch.num_columns - 1)):
                if index is None:
                    _, _, first = K.find_words(data, offs, K.ALNUM)
                    found = ((n, [], [], (0, 0, None)) for n in np.diff(first).tolist())
                else:
                    found = search_block(data, offs, index, longest)
                for w, s, i, m in found:
                    words.append(w)
                    spans.append([{"start": a, "end": b} for a, b in s])
                    items.append(i)
                    best.append({"words": m[0], "start": m[1], "item_id": m[2]})
            keep = [batch.column(i) for i in range(batch.num_columns - 1)]
            yield pa.RecordBatch.from_arrays([*keep, pa.array(words, pa.int64()), pa.array(spans, _SPANS), pa.array(items, pa.list_(pa.string())), pa.array(best, _LONGEST)],
                                             names=[*batch.schema.names[:-1], *fresh])

    return run


def _slices(benchmark: DataFrame, limit: int) -> Iterator[tuple[list[str | None], list[str | None]]]:
    names, texts, held = [], [], 0
    for r in benchmark.select(F.col("item_id").cast("string").alias("i"), F.col("text").cast("string").alias("t")).toLocalIterator():
        if r.t:
            names.append(r.i)
            texts.append(r.t)
            held += 4 * len(r.t)
            if held >= limit:
                yield names, texts
                names, texts, held = [], [], 0
    if names:
        yield names, texts


def _indexes(benchmark: DataFrame, window: int, limit: int) -> Iterator[tuple[object, bool]]:
    """(broadcast index, is it the last?) one after the other: a slice is read, indexed and sent only when it is asked for."""
    made = (t for names, items in _slices(benchmark, limit) if (t := index_items(names, items, window)) is not None)
    held = next(made, None)
    while held is not None:
        after = next(made, None)
        yield benchmark.sparkSession.sparkContext.broadcast(held), after is None
        held = after


def _found(prefix: str = "") -> str:
    kinds = {"n_words": "long", "spans": "array<struct<start:int,end:int>>", "items": "array<string>", "longest": "struct<words:int,start:int,item_id:string>"}
    return ", ".join(f"{prefix}{k} {v}" for k, v in kinds.items())


def find_benchmark(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW_WORDS, slice_bytes: int = SLICE_BYTES) -> DataFrame:
    """doc_id, text_hash, n_words, spans, items, longest for each row of ``docs`` (doc_id, text; other columns are ignored).

    spans: the hit words, merged; items: names of the items with a window in the
    text; longest: the longest verbatim match.  Null texts have no words; items
    without words are skipped; items without an id hit but are not listed.  An
    empty benchmark hits nothing.  The index is broadcast in slices of bounded
    size; with more than one, each takes a pass of its own, whose results are
    written before the next slice is sent, and the passes are merged by row.
    """
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("text_hash"), F.col("text").cast("string").alias("text"))
    schema = f"doc_id long, text_hash long, {_found()}"
    scratch, passes = None, []
    for t, last in _indexes(benchmark, window, slice_bytes):
        found = texts.mapInArrow(_searcher(t), schema)
        if last and not passes:
            return found
        scratch = scratch or Scratch(docs.sparkSession, "decontaminate")
        passes.append(scratch.save(found, f"slice-{len(passes)}"))
        t.destroy()
    if not passes:
        return texts.mapInArrow(_searcher(None), schema)
    every = reduce(DataFrame.union, passes)
    merged = every.groupBy("doc_id", "text_hash").agg(
        F.max("n_words").alias("n_words"), F.flatten(F.collect_set("spans")).alias("spans"), F.array_distinct(F.flatten(F.collect_set("items"))).alias("items"),
        F.max("longest").alias("longest"), (F.count("*") / len(passes)).cast("int").alias("copies"))
    return merged.withColumn("copy", F.explode(F.sequence(F.lit(1), "copies"))).drop("copy", "copies")


def hit_words(spans) -> F.Column:
    """Words covered by spans, which may overlap: one walk over the sorted spans."""
    start = F.struct(F.lit(0).alias("n"), F.lit(0).alias("done"))
    walk = F.aggregate(F.array_sort(spans), start, lambda x, s: F.struct((x["n"] + F.greatest(F.lit(0), s["end"] - F.greatest(s["start"], x["done"]))).alias("n"), F.greatest(x["done"], s["end"]).alias("done")))
    return walk["n"]


def contamination(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW_WORDS, slice_bytes: int = SLICE_BYTES) -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256, contaminated and the longest match, one row per row of ``docs``."""
    found = find_benchmark(docs, benchmark, window, slice_bytes)
    return found.select(
        "doc_id", "n_words", hit_words(F.col("spans")).cast("long").alias("n_hit"), F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join(F.array_sort("items"), ","), 256).alias("items_sha256"), (F.size("spans") > 0).alias("contaminated"),
        F.col("longest.words").cast("long").alias("longest_words"), F.col("longest.start").cast("long").alias("longest_start"), F.col("longest.item_id").alias("longest_item"))


def remove_contaminated(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW_WORDS, slice_bytes: int = SLICE_BYTES) -> DataFrame:
    """The rows of ``docs`` whose text holds no benchmark window, with their columns; rows stay where they are, no shuffle."""
    out, scratch, turn = docs, None, 0
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema.fields)
    for t, last in _indexes(benchmark, window, slice_bytes):
        seen = out.select(*out.columns, F.col("text").cast("string").alias("__mm_text")).mapInArrow(_searcher(t, "__mm_", longest=False), f"{schema}, {_found('__mm_')}")
        out = seen.where(F.size("__mm_spans") == 0).select(*docs.columns)
        if not last:
            scratch, turn = scratch or Scratch(docs.sparkSession, "decontaminate"), turn + 1
            out = scratch.save(out, f"slice-{turn}")
            t.destroy()
    return out
