"""Near-duplicate groups by circulant MinHash, banding and exact verification.

The universe of shingle hashes is the integers below 2**32.  One permutation
scatters a document's shingles, a second one, shifted circularly by k places,
gives coordinate k as the smallest image; so two permutations make all
coordinates.  Rows of coordinates are banded; documents that share a band are
candidates, candidates whose coordinates agree too rarely are dropped (the
bound lies five standard deviations below the similarity asked for), and the
rest are compared on their full shingle sets.

No group is expanded into all pairs: equal sets collapse to one member first,
each band's members are compared with its smallest member, and only where a
band's members are still in different components those outside its largest
component meet the others again, in blocks of bounded size.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels as K
from .common import Scratch

SHINGLE_WORDS = 5
BANDS, ROWS = 40, 4
BLOCK_MEMBERS = 512

_U32 = np.uint32
_SHORT = np.uint64(0x51ED270B9C1F2A4D)


def shingle_sets(texts: pa.Array, words: int = SHINGLE_WORDS) -> Iterator[np.ndarray]:
    """The sorted distinct shingle hashes of each text; a text of fewer words is one shingle, one without words none."""
    for row, end, data, offs in K.blocks(texts):
        starts, ends, first = K.find_words(data, offs)
        h = K.word_hashes(data, starts, ends, fold=True)
        windows = K.window_hashes(h, words)
        for a, b in zip(first[:-1].tolist(), first[1:].tolist(), strict=True):
            if b - a >= words:
                yield np.unique(windows[a : b - words + 1])
            elif b > a:
                yield K.mix64(K.window_hashes(h[a:b], b - a) ^ _SHORT)
            else:
                yield h[:0]


def circulant_signature(shingles: np.ndarray, coordinates: int) -> np.ndarray:
    """Coordinate k is the smallest image under the second permutation shifted by k of the shingles' first images."""
    first = (shingles ^ (shingles >> np.uint64(32))).astype(_U32)
    shifts = np.arange(coordinates, dtype=_U32)
    best = np.full(coordinates, 0xFFFFFFFF, _U32)
    for at in range(0, len(first), 1024):
        x = first[at : at + 1024, None] + shifts
        x ^= x >> _U32(16)
        x *= _U32(0x85EBCA6B)
        x ^= x >> _U32(13)
        x *= _U32(0xC2B2AE35)
        x ^= x >> _U32(16)
        np.minimum(best, x.min(axis=0), out=best)
    return best


def band_keys(signature: np.ndarray, bands: int, rows: int) -> np.ndarray:
    parts = signature.astype(np.uint64).reshape(bands, rows)
    key = np.arange(bands, dtype=np.uint64) + np.uint64(1)
    for r in range(rows):
        key = K.mix64(key * np.uint64(0x9E3779B97F4A7C15) + parts[:, r])
    return key.view(np.int64)


def _signer(bands: int, rows: int, words: int):
    def sign(batches):
        for batch in batches:
            ids, out = batch.column(0), {k: [] for k in ("n", "f1", "f2", "bands", "sig")}
            for s in shingle_sets(batch.column(1), words):
                out["n"].append(len(s))
                out["f1"].append(int(K.mix64(s).sum(dtype=np.uint64).view(np.int64)))
                out["f2"].append(int(K.mix64(s ^ np.uint64(0x6A09E667F3BCC909)).sum(dtype=np.uint64).view(np.int64)))
                sig = circulant_signature(s, bands * rows) if len(s) else np.zeros(0, _U32)
                out["bands"].append(band_keys(sig, bands, rows) if len(s) else np.zeros(0, np.int64))
                out["sig"].append(sig.astype(np.uint8).tobytes())
            yield pa.RecordBatch.from_arrays(
                [ids, pa.array(out["n"], pa.int64()), pa.array(out["f1"], pa.int64()), pa.array(out["f2"], pa.int64()),
                 pa.array(out["bands"], pa.list_(pa.int64())), pa.array(out["sig"], pa.binary())],
                names=["doc_id", "n", "f1", "f2", "bands", "sig"])

    return sign


def _agreeing(least: int):
    def keep(batches):
        for b in batches:
            x = np.frombuffer(b"".join(b.column(2).to_pylist()), np.uint8).reshape(b.num_rows, -1)
            y = np.frombuffer(b"".join(b.column(3).to_pylist()), np.uint8).reshape(b.num_rows, -1)
            hit = pa.array((x == y).sum(axis=1) >= least)
            yield pa.RecordBatch.from_arrays([b.column(0).filter(hit), b.column(1).filter(hit)], names=["a", "b"])

    return keep


def _similar(percent: int, words: int):
    def keep(batches):
        for b in batches:
            hit = []
            for x, y in zip(shingle_sets(b.column(2), words), shingle_sets(b.column(3), words), strict=True):
                both = len(np.intersect1d(x, y, assume_unique=True))
                hit.append(100 * both >= percent * (len(x) + len(y) - both))
            hit = pa.array(hit, pa.bool_())
            yield pa.RecordBatch.from_arrays([b.column(0).filter(hit), b.column(1).filter(hit)], names=["a", "b"])

    return keep


def _block_links(least: int, percent: int, words: int):
    """Links that join components within each block; rows come sorted by block.

    A pair is looked at in its first common band only (by the keys that make
    the groups, not by the shortened coordinates), the most alike pairs first,
    and no longer once its members are joined, so a block gives fewer links than
    it has members.  Of two members outside the largest component the one of
    smaller id is the left one.
    """

    def compare(rows: pa.Table) -> list[tuple[int, int]]:
        doc, comp, band = rows["doc_id"].to_numpy(), rows["comp"].to_numpy(), rows["band"][0].as_py()
        left, right, stray = (rows[c].to_numpy(zero_copy_only=False) for c in ("is_left", "is_right", "stray"))
        sig = np.frombuffer(b"".join(rows["sig"].to_pylist()), np.uint8).reshape(len(doc), -1)
        keys = rows["bands"].combine_chunks().flatten().to_numpy().reshape(len(doc), -1)
        names, root = np.unique(comp, return_inverse=True)
        if len(names) == 1:
            return []
        ys, pairs = np.flatnonzero(right), []
        for x in np.flatnonzero(left).tolist():
            others = ys[(comp[ys] != comp[x]) & (~stray[ys] | (doc[ys] > doc[x]))]
            alike = (sig[others] == sig[x]).sum(axis=1)
            near = alike >= least
            if near.any():
                common = (keys[others[near]] == keys[x]).argmax(axis=1) == band
                pairs.append(np.stack([alike[near][common], np.full(int(common.sum()), x), others[near][common]]))
        if not pairs:
            return []
        pairs = np.concatenate(pairs, axis=1)
        pairs = pairs[:, np.argsort(-pairs[0], kind="stable")]
        head = list(range(len(names)))

        def find(i: int) -> int:
            while head[i] != i:
                head[i] = head[head[i]]
                i = head[i]
            return i

        texts, sets, links = rows["text"], {}, []
        for x, y in zip(pairs[1].tolist(), pairs[2].tolist(), strict=True):
            p, q = find(int(root[x])), find(int(root[y]))
            if p != q:
                for i in (x, y):
                    if i not in sets:
                        sets[i] = next(shingle_sets(pa.array([texts[i].as_py()]), words))
                both = len(np.intersect1d(sets[x], sets[y], assume_unique=True))
                if 100 * both >= percent * (len(sets[x]) + len(sets[y]) - both):
                    head[p] = q
                    links.append((int(doc[x]), int(doc[y])))
        return links

    def run(batches):
        rest = None
        for batch in batches:
            t = pa.Table.from_batches([batch])
            rest = t if rest is None else pa.concat_tables([rest, t]).combine_chunks()
            names = [rest[c].to_numpy() for c in ("key", "i", "j")]
            cuts = (np.flatnonzero(np.any([c[1:] != c[:-1] for c in names], axis=0)) + 1).tolist()
            links = [x for a, b in zip([0, *cuts[:-1]], cuts, strict=False) for x in compare(rest.slice(a, b - a))]
            if cuts:
                rest = rest.slice(cuts[-1])
            yield _pairs(links)
        if rest is not None and rest.num_rows:
            yield _pairs(compare(rest))

    return run


def _pairs(links: list[tuple[int, int]]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([x[i] for x in links], pa.int64()) for i in (0, 1)], names=["a", "b"])


def connected_components(scratch: Scratch, edges: DataFrame, name: str) -> DataFrame:
    """(node, label): label is the smallest node reachable over the edges (a, b).

    Each round takes the smallest label among neighbours, then the label of
    that label, so the rounds grow with the logarithm of the longest path.
    """
    both = scratch.save(edges.select("a", "b").union(edges.select(F.col("b"), F.col("a"))).where("a <> b").distinct(), f"{name}-edges")
    labels = scratch.save(both.groupBy(F.col("a").alias("node")).agg(F.least(F.col("a"), F.min("b")).alias("label")), f"{name}-0")
    turn = 0
    while True:
        turn += 1
        near = (both.join(labels.select(F.col("node").alias("b"), "label"), "b").groupBy(F.col("a").alias("node")).agg(F.min("label").alias("near")))
        better = labels.join(near, "node", "left").select("node", F.col("label").alias("old"), F.least("label", "near").alias("label"))
        jump = labels.select(F.col("node").alias("label"), F.col("label").alias("next"))
        new = scratch.save(better.join(jump, "label", "left").select("node", "old", F.least("label", "next").alias("label")), f"{name}-{turn}")
        if new.where("label < old").limit(1).count() == 0:
            return new.select("node", "label")
        labels = new.select("node", "label")


def near_duplicates(docs: DataFrame, percent: int = 75, words: int = SHINGLE_WORDS, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """doc_id, n_shingles, component_id, kept for each row of ``docs`` (doc_id, text; other columns are ignored).

    Null and blank texts have an empty set and stand alone.  Rows without a
    doc_id stand alone too, with a null component_id, and are kept.  Rows that
    repeat a doc_id are one node.  Equal sets are linked whatever their size.
    """
    spark = docs.sparkSession
    scratch = Scratch(spark, "minhash")
    p = percent / 100
    k = bands * rows
    least = max(1, math.floor(k * p - 5 * math.sqrt(k * p * (1 - p))))
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    signed = scratch.save(texts.mapInArrow(_signer(bands, rows, words), "doc_id long, n long, f1 long, f2 long, bands array<long>, sig binary"), "signatures")
    whole = signed.where("n > 0 and doc_id is not null")
    classes = scratch.save(whole.groupBy("f1", "f2", "n").agg(F.min("doc_id").alias("rep")), "classes")
    leaders = whole.join(classes.select(F.col("rep").alias("doc_id"), "f1", "f2", "n"), ["doc_id", "f1", "f2", "n"], "left_semi")
    banded = leaders.select("doc_id", F.posexplode("bands").alias("band", "key"))
    shared = banded.groupBy("key").agg(F.min("doc_id").alias("head"), F.max("doc_id").alias("last")).where("head < last").select("key", "head")
    members = scratch.save(banded.join(shared, "key"), "members")
    sigs = signed.select("doc_id", "sig", "bands").where("doc_id is not null and n > 0")

    here = scratch.save(texts.where("doc_id is not null").join(members.select("doc_id").distinct(), "doc_id", "left_semi"), "candidates")

    def verified(pairs: DataFrame) -> DataFrame:
        near = (pairs.join(here.select(F.col("doc_id").alias("a"), F.col("text").alias("ta")), "a").join(here.select(F.col("doc_id").alias("b"), F.col("text").alias("tb")), "b"))
        return near.select("a", "b", "ta", "tb").mapInArrow(_similar(percent, words), "a long, b long")

    star = members.where("doc_id <> head").select(F.col("head").alias("a"), F.col("doc_id").alias("b")).distinct()
    star = star.join(sigs.select(F.col("doc_id").alias("a"), F.col("sig").alias("sa")), "a").join(sigs.select(F.col("doc_id").alias("b"), F.col("sig").alias("sb")), "b")
    star = scratch.save(star.select("a", "b", "sa", "sb").mapInArrow(_agreeing(least), "a long, b long"), "star")
    first = scratch.save(verified(star), "links-1")
    labels = connected_components(scratch, first, "components-1")

    placed = members.join(labels.withColumnRenamed("node", "doc_id"), "doc_id", "left").select("key", "band", "doc_id", F.coalesce("label", "doc_id").alias("comp"))
    placed = scratch.save(placed, "placed")
    # of a band that isn't one component yet: strays meet all members, chunk by chunk; the members of its largest component don't meet each other
    parts = placed.groupBy("key", "comp").agg(F.count("*").alias("c"))
    open_keys = parts.groupBy("key").agg(F.max(F.struct("c", "comp")).alias("main"), F.sum("c").alias("m"), F.count("*").alias("kinds")).where("kinds > 1")
    chunks = lambda n: F.ceil(n / BLOCK_MEMBERS).cast("int")
    open_keys = open_keys.select("key", F.col("main.comp").alias("main"), chunks(F.col("m") - F.col("main.c")).alias("lefts"), chunks(F.col("m")).alias("rights"))
    open_rows = placed.join(open_keys, "key").withColumns({"stray": F.col("comp") != F.col("main"), "own_left": F.pmod(F.xxhash64("doc_id", "key"), F.col("lefts")), "own_right": F.pmod(F.xxhash64("key", "doc_id"), F.col("rights"))})
    cell = lambda i, j, is_left, is_right: F.struct(i.cast("int").alias("i"), j.cast("int").alias("j"), F.lit(is_left).alias("is_left"), F.lit(is_right).alias("is_right"))
    to_left = F.transform(F.sequence(F.lit(0), F.col("rights") - 1), lambda j: cell(F.col("own_left"), j, True, False))
    to_right = F.transform(F.sequence(F.lit(0), F.col("lefts") - 1), lambda i: cell(i, F.col("own_right"), False, True))
    open_rows = open_rows.select("key", "band", "doc_id", "comp", "stray", F.explode(F.when(F.col("stray"), F.concat(to_left, to_right)).otherwise(to_right)).alias("at")).select("key", "band", "doc_id", "comp", "stray", "at.*")
    open_rows = open_rows.groupBy("key", "band", "doc_id", "comp", "stray", "i", "j").agg(F.max("is_left").alias("is_left"), F.max("is_right").alias("is_right"))
    blocks = open_rows.join(sigs, "doc_id").join(here, "doc_id").select("key", "i", "j", "band", "doc_id", "comp", "stray", "is_left", "is_right", "sig", "bands", "text").repartition("key", "i", "j").sortWithinPartitions("key", "i", "j")
    second = scratch.save(blocks.mapInArrow(_block_links(least, percent, words), "a long, b long").distinct(), "links-2")
    labels = connected_components(scratch, first.union(second), "components-2")

    rep_of = classes.join(labels.withColumnRenamed("node", "rep"), "rep", "left").select("f1", "f2", "n", F.coalesce("label", "rep").alias("comp"))
    out = signed.select("doc_id", "n", "f1", "f2").join(rep_of, ["f1", "f2", "n"], "left")
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("comp", "doc_id"))
    return out.select("doc_id", F.col("n").alias("n_shingles"), component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(True)).alias("kept"))
