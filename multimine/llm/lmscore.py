"""Scores of texts under a word trigram model of the corpus, held in Elias-Fano tries.

The corpus is counted and queried at once, in two rounds over packed batches of
documents.  First each batch lists its distinct words with their training
counts, dealt out by the word; a shard adds them up and numbers its words by
frequency.  Then each batch lists its distinct word pairs and triples by those
numbers, dealt out by their first word, and by the second as well where the
first is frequent.  A shard adds the counts, smooths them, builds a trie of three
levels in mapped files, looks up every list by context-relative successor search
and answers in the lists' order.  A last pass over the batches adds up each
document's logarithms.

The model interpolates each order with the one below, which weighs as much as a
fixed number of occurrences; so a share needs the counts of an n-gram and of its
context only, and is the same however the corpus is dealt out.
"""

from __future__ import annotations

import math
import shutil
import tempfile
import zlib

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels as K
from .common import BATCH_BYTES, Batches, Scratch, pack_ints, pack_sorted, shard_of, unpack_ints, unpack_sorted, unpack_table
from .trie import NgramTrie, dequantise

#: Hashes that stand for the start and the end of a text.
START, END = np.uint64(0x0123456789ABCDEF), np.uint64(0xFEDCBA9876543210)
#: Occurrences that the order below counts as, for pairs and for triples.
PAIR_PRIOR, TRIPLE_PRIOR = 400.0, 3.0
#: Bytes of text whose n-grams one shard holds, about.
SHARD_BYTES = 7 << 20
#: A word with more than this share of a shard's tokens is split by the word that follows.
SPLIT_SHARE = 0.25


def is_training(doc_id: int | None, modulus: int, held_out: int) -> bool:
    return zlib.crc32(("" if doc_id is None else str(doc_id)).encode()) % modulus != held_out


class Tokens:
    """A batch's tokens: distinct hashes (with START), each token's place in them, its row and whether it is its text's first."""

    def __init__(self, docs: pa.Table, modulus: int, held_out: int):
        hashes, counts = [np.zeros(0, np.uint64)], [np.zeros(0, np.int64)]
        for _, _, data, offs in K.blocks(docs["text"]):
            starts, ends, first = K.find_words(data, offs)
            hashes.append(K.word_hashes(data, starts, ends, fold=True))
            counts.append(np.diff(first))
        words, counts = np.concatenate(hashes), np.concatenate(counts)
        self.ids = docs["doc_id"].to_pylist()
        self.sizes = counts + 1
        self.row = np.repeat(np.arange(len(counts)), self.sizes)
        last = np.cumsum(self.sizes) - 1
        self.heads = np.concatenate([[0], last[:-1] + 1]).astype(np.int64)[: len(last)]
        token = np.full(len(words) + len(counts), END)
        inner = np.ones(len(token), bool)
        inner[last] = False
        token[inner] = words
        self.distinct, place = K.distinct(np.append(token, START))
        self.place, self.start = place[:-1], int(place[-1])
        self.training = np.array([is_training(i, modulus, held_out) for i in self.ids], bool)
        self.train = self.training[self.row]

    def counts(self) -> np.ndarray:
        """Training tokens of each distinct word; START counts the training texts."""
        out = np.bincount(self.place, self.train, len(self.distinct)).astype(np.uint32)
        out[self.start] += self.training.sum()
        return out

    def grams(self) -> None:
        """Distinct pairs (context, word) and triples (pair before, word), by places; each token's pair and triple, -1 for a text's first token."""
        context = np.concatenate([[self.start], self.place[:-1]]).astype(np.int64)
        context[self.heads] = self.start
        self.context = context
        self.pair, self.pairs = pd.factorize(context << 32 | self.place)
        second = np.ones(len(self.place), bool)
        second[self.heads] = False
        at = np.flatnonzero(second)
        inverse, self.triples = pd.factorize(self.pair[at - 1].astype(np.int64) << 32 | self.place[at])
        self.triple = np.full(len(self.place), -1, np.int64)
        self.triple[at] = inverse


def order_of(*keys: tuple[np.ndarray, int]) -> np.ndarray:
    """The order of different rows by (key, bound) after (key, bound), keys non-negative and below their bounds: as one integer where it holds them all."""
    if math.prod(max(1, n) for _, n in keys) >= 1 << 63:
        return np.lexsort([k for k, _ in reversed(keys)])
    one = np.zeros(len(keys[0][0]), np.int64)
    for k, n in keys:
        one = one * max(1, n) + k
    return np.argsort(one)


class Lists:
    """A batch's pairs and triples in the order in which shards are asked for them: by shard, then by the words' numbers."""

    def __init__(self, t: Tokens, ids: np.ndarray, counts: np.ndarray, shards: int, tokens: int):
        t.grams()
        a, b = t.pairs >> 32, t.pairs & 0xFFFFFFFF
        parts = np.minimum(shards, 1 + (counts * (shards / (SPLIT_SHARE * max(1, tokens)))).astype(np.int64))
        mixed = K.mix64(ids.astype(np.uint64) + np.uint64(1))
        shard = (shard_of(mixed, shards)[a] + (mixed[b] % parts[a].astype(np.uint64)).astype(np.int64)) % shards
        number = np.empty(len(ids), np.int64)  # the words' numbers, without gaps
        number[np.argsort(ids)] = np.arange(len(ids))
        self.pair_order = order_of((shard, shards), (number[a], len(ids)), (number[b], len(ids)))
        self.shard, self.a, self.b = shard[self.pair_order], a[self.pair_order], b[self.pair_order]
        rank = np.empty(len(a), np.int64)
        rank[self.pair_order] = np.arange(len(a))
        above, w = rank[t.triples >> 32], t.triples & 0xFFFFFFFF
        self.triple_order = order_of((above, len(a)), (number[w], len(ids)))
        self.above, self.w = above[self.triple_order], w[self.triple_order]

    def cuts(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """The shards asked, and where their pairs and triples begin."""
        which, pairs = K.cuts_of(self.shard)
        return which, pairs, np.searchsorted(self.above, pairs)


def _each(batches):
    for b in batches:
        for number, packed in zip(b["batch"].to_pylist(), b["packed"], strict=True):
            yield number, unpack_table(packed.as_py())


_WORDS = "batch long, shard long, words binary, counts binary"


def _ask_words(shards: int, modulus: int, held_out: int):
    def ask(batches):
        for batch, docs in _each(batches):
            t = Tokens(docs, modulus, held_out)
            counts = t.counts()
            which, cuts = K.cuts_of(shard_of(t.distinct, shards))
            parts = list(zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True))
            yield pa.RecordBatch.from_arrays([pa.array([batch] * len(parts), pa.int64()), pa.array(which, pa.int64()), pa.array([pack_sorted(t.distinct[x:y]) for x, y in parts], pa.binary()), pa.array([pack_ints(counts[x:y]) for x, y in parts], pa.binary())],
                                             names=["batch", "shard", "words", "counts"])

    return ask


_ANSWERS = "batch long, shard long, kind int, x binary, y binary, z binary, n long, v long"


def _answers(kind: int, batches: list[int], shard: int, x: list, y: list, z: list, n: int | None = None, v: int | None = None) -> pa.Table:
    """Rows for batches; with ``n`` a last row, batch -1, of the shard's totals."""
    more = n is not None
    return pa.table({"batch": pa.array([*batches, *[-1] * more], pa.int64()), "shard": pa.array([shard] * (len(batches) + more), pa.int64()), "kind": pa.array([kind] * (len(batches) + more), pa.int32()),
                     **{name: pa.array([*c, *[None] * more], pa.binary()) for name, c in (("x", x), ("y", y), ("z", z))},
                     "n": pa.array([*[None] * len(batches), *[n] * more], pa.int64()), "v": pa.array([*[None] * len(batches), *[v] * more], pa.int64())})


def _number_words(shards: int):
    """Adds up the counts of a shard's words and numbers them, the frequent first; numbers of different shards differ."""

    def answer(asked: pa.Table) -> pa.Table:
        shard = asked["shard"][0].as_py()
        lists = [unpack_sorted(b) for b in asked["words"].to_pylist()]
        words, place = K.distinct(np.concatenate(lists))
        counts = np.bincount(place, np.concatenate([unpack_ints(b, np.uint32) for b in asked["counts"].to_pylist()]), len(words)).astype(np.int64)
        ids = np.empty(len(words), np.int64)
        ids[np.lexsort((words, -counts))] = np.arange(len(words)) * shards + shard
        cuts = np.cumsum([0, *map(len, lists)])
        own = [place[x:y] for x, y in zip(cuts[:-1], cuts[1:], strict=True)]
        real = counts[words != START]
        return _answers(1, asked["batch"].to_pylist(), shard, [pack_ints(ids[p]) for p in own], [pack_ints(counts[p]) for p in own], [None] * len(own), int(real.sum()), int((real > 0).sum()))

    return answer


def _told_words(replies: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    """Numbers and counts of a batch's distinct words, which lie in the order of the shards."""
    own = sorted(((s, x, y) for s, k, x, y in zip(*(replies[c].to_pylist() for c in ("shard", "kind", "x", "y")), strict=True) if k == 1), key=lambda r: r[0])
    return np.concatenate([unpack_ints(x, np.int64) for _, x, _ in own]), np.concatenate([unpack_ints(y, np.int64) for _, _, y in own])


_GRAMS = "batch long, shard long, a binary, totals binary, a_fans binary, b binary, b_counts binary, b_fans binary, c binary, c_counts binary"


def _ask_grams(shards: int, modulus: int, held_out: int, tokens: int):
    def ask(held: pa.Table, replies: pa.Table) -> pa.Table:
        t = Tokens(unpack_table(held["packed"][0].as_py()), modulus, held_out)
        ids, counts = _told_words(replies)
        lists = Lists(t, ids, counts, shards, tokens)
        pair_counts = np.bincount(t.pair, t.train, len(t.pairs)).astype(np.uint32)[lists.pair_order]
        has = t.triple >= 0
        triple_counts = np.bincount(t.triple[has], t.train[has], len(t.triples)).astype(np.uint32)[lists.triple_order]
        fans = np.bincount(lists.above, minlength=len(t.pairs)).astype(np.uint32)
        which, pairs, triples = lists.cuts()
        out = {c: [] for c in ("a", "totals", "a_fans", "b", "b_counts", "b_fans", "c", "c_counts")}
        for p, q, u, v in zip(pairs[:-1].tolist(), pairs[1:].tolist(), triples[:-1].tolist(), triples[1:].tolist(), strict=True):
            heads, cuts = K.cuts_of(lists.a[p:q])
            out["a"].append(pack_sorted(ids[heads]))
            out["totals"].append(pack_ints(counts[heads]))
            out["a_fans"].append(pack_ints(np.diff(cuts).astype(np.uint32)))
            out["b"].append(pack_ints(ids[lists.b[p:q]]))
            out["b_counts"].append(pack_ints(pair_counts[p:q]))
            out["b_fans"].append(pack_ints(fans[p:q]))
            out["c"].append(pack_ints(ids[lists.w[u:v]]))
            out["c_counts"].append(pack_ints(triple_counts[u:v]))
        batch = held["batch"][0].as_py()
        return pa.table({"batch": pa.array([batch] * len(which), pa.int64()), "shard": pa.array(which, pa.int64()), **{c: pa.array(x, pa.binary()) for c, x in out.items()}})

    return ask


def _merged(parents: np.ndarray, symbols: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Distinct (parent, symbol) with their counts added up, by parent and symbol, and each row's place."""
    names, symbol = K.distinct(symbols)
    keys, place = K.distinct(parents.astype(np.int64) * max(1, len(names)) + symbol)
    return keys // max(1, len(names)), names[keys % max(1, len(names))] if len(names) else names, np.bincount(place, counts, len(keys)).astype(np.int64), place


def shard_trie(firsts: np.ndarray, totals: np.ndarray, pairs: tuple, triples: tuple) -> NgramTrie:
    """Three levels: first words, pairs, triples; pairs and triples are (parent, symbol, count), counts positive, sorted."""
    (pa_, ps, pc), (ta, ts, tc) = pairs, triples
    return NgramTrie.build(1 + int(max(x.max(initial=0) for x in (firsts, ps, ts))), [np.zeros(len(firsts), np.int64), pa_, ta], [firsts, ps, ts],
                           [np.zeros(len(firsts)), pc / (totals[pa_] + PAIR_PRIOR), tc / (pc[ta] + TRIPLE_PRIOR)], [PAIR_PRIOR / (totals + PAIR_PRIOR), TRIPLE_PRIOR / (pc + TRIPLE_PRIOR), np.zeros(0)])


def _answer_grams(asked: pa.Table) -> pa.Table:
    ints = lambda c, kind: [unpack_ints(b, kind) for b in asked[c].to_pylist()]
    firsts, a_fans, b, b_fans, c = [unpack_sorted(x).astype(np.int64) for x in asked["a"].to_pylist()], ints("a_fans", np.uint32), ints("b", np.int64), ints("b_fans", np.uint32), ints("c", np.int64)
    first, a_place = np.unique(np.concatenate(firsts), return_inverse=True)
    totals = np.zeros(len(first), np.int64)
    totals[a_place] = np.concatenate(ints("totals", np.int64))
    pair_a, pair_b, pair_n, pair_place = _merged(np.repeat(a_place, np.concatenate(a_fans)), np.concatenate(b), np.concatenate(ints("b_counts", np.uint32)))
    triple_p, triple_c, triple_n, triple_place = _merged(np.repeat(pair_place, np.concatenate(b_fans)), np.concatenate(c), np.concatenate(ints("c_counts", np.uint32)))
    seen, deep = pair_n > 0, triple_n > 0
    rank = np.cumsum(seen) - 1  # a triple that was seen has a pair that was
    trie = shard_trie(first, totals, (pair_a[seen], pair_b[seen], pair_n[seen]), (rank[triple_p[deep]], triple_c[deep], triple_n[deep]))
    folder = tempfile.mkdtemp(prefix="trie-")
    try:  # the trie lives in the task's own folder and goes with it; a task that runs again builds it again
        trie.save(folder)
        trie = NgramTrie.mapped(folder)
        # each different n-gram is looked up once, however many lists have it
        at = trie.child(1, trie.child(0, np.zeros(len(first), np.int64), first)[pair_a], pair_b)
        under = trie.child(2, at[triple_p], triple_c)
        pair_codes, pair_weights, triple_codes = trie.codes(1, at), trie.weights(1, at), trie.codes(2, under)
        del trie
    finally:
        shutil.rmtree(folder, ignore_errors=True)
    told = lambda codes, place, lists: [pack_ints(codes[p]) for p in np.split(place, np.cumsum([len(x) for x in lists])[:-1])]
    x, y, z = told(pair_codes, pair_place, b), told(pair_weights, pair_place, b), told(triple_codes, triple_place, c)
    return _answers(2, asked["batch"].to_pylist(), asked["shard"][0].as_py(), x, y, z)


_SCORES = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"


def _scorer(shards: int, modulus: int, held_out: int, tokens: int, kinds: int):
    def score(held: pa.Table, replies: pa.Table) -> pa.Table:
        t = Tokens(unpack_table(held["packed"][0].as_py()), modulus, held_out)
        ids, counts = _told_words(replies)
        lists = Lists(t, ids, counts, shards, tokens)
        own = sorted(((s, x, y, z) for s, k, x, y, z in zip(*(replies[c].to_pylist() for c in ("shard", "kind", "x", "y", "z")), strict=True) if k == 2), key=lambda r: r[0])

        def in_order(column: int, order: np.ndarray) -> np.ndarray:
            out = np.zeros(len(order), np.uint16)
            out[order] = np.concatenate([unpack_ints(r[column], np.uint16) for r in own])
            return dequantise(out)

        pair_share, weight, triple_share = in_order(1, lists.pair_order), in_order(2, lists.pair_order), in_order(3, lists.triple_order)
        single = (counts + 1) / (tokens + kinds + 1)
        lower = single[t.place]
        joint = pair_share[t.pair] + PAIR_PRIOR / (counts[t.context] + PAIR_PRIOR) * lower
        at = np.flatnonzero(t.triple >= 0)
        before = weight[t.pair[at - 1]]
        joint[at] = triple_share[t.triple[at]] + np.where(before > 0, before, 1) * joint[at]
        rows = len(t.sizes)
        add = lambda x: np.bincount(t.row, x, rows)
        return pa.table({"doc_id": pa.array(t.ids, pa.int64()), "held_out": pa.array(~t.training, pa.bool_()), "n_tokens": pa.array(t.sizes, pa.int64()),
                         "n_known": pa.array(add((counts > 0)[t.place]).astype(np.int64)), "train_tokens": pa.array([tokens] * rows, pa.int64()),
                         "base_score": pa.array(add(np.log10(lower))), "score": pa.array(add(np.log10(joint)))})

    return score


def score_texts(docs: DataFrame, modulus: int = 7, held_out: int = 2, batch_bytes: int = BATCH_BYTES, shard_bytes: int = SHARD_BYTES) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score for each row of ``docs`` (doc_id, text; other columns are ignored).

    Rows whose crc32(doc_id as text) leaves ``held_out`` modulo ``modulus`` are
    scored only; a null doc_id counts as an empty string.  Null and empty texts
    are a single end token.  Repeated rows count each.  An empty table gives
    no rows.
    """
    scratch = Scratch(docs.sparkSession, "lmscore")
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    dealt = Batches(scratch, texts, batch_bytes)
    shards = max(1, math.ceil(dealt.bytes / shard_bytes))
    held = dealt.table.select("batch", "packed")
    words = scratch.save(held.mapInArrow(_ask_words(shards, modulus, held_out), _WORDS).groupBy("shard").applyInArrow(_number_words(shards), _ANSWERS), "words")
    sums = words.where("batch = -1").agg(F.sum("n").alias("n"), F.sum("v").alias("v")).first()
    tokens, kinds = int(sums.n or 0), int(sums.v or 0)
    words = words.where("batch >= 0").select("batch", "shard", "kind", "x", "y", "z")
    asked = held.groupBy("batch").cogroup(words.groupBy("batch")).applyInArrow(_ask_grams(shards, modulus, held_out, tokens), _GRAMS)
    grams = scratch.save(asked.groupBy("shard").applyInArrow(_answer_grams, _ANSWERS), "grams").select("batch", "shard", "kind", "x", "y", "z")
    del asked
    return held.groupBy("batch").cogroup(words.union(grams).groupBy("batch")).applyInArrow(_scorer(shards, modulus, held_out, tokens, kinds), _SCORES)
