"""Quality by the perplexity of a byte n-gram model of trusted text.

Texts are read as bytes, each text closed and led by an edge symbol, so every
character counts and an n-gram is a number.  N-grams of all trusted documents but those held out are
counted and joined with the counts of their contexts, order by order, which
gives the shares and weights of interpolated modified Kneser-Ney smoothing.

The model is never held in one place.  Batches of documents list their distinct
n-grams of the highest order for shards of the n-gram space; the n-grams asked
for are joined with the model's shares and weights from the lowest order up,
and each batch gets back one probability for each entry of its lists.  A
document is kept if its perplexity is no higher than a quantile of the trusted
documents in its language that the model wasn't trained on.
"""

from __future__ import annotations

import math
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import kernels as K
from .common import BATCH_BYTES, Batches, Scratch, pack_ints, pack_sorted, shard_of, unpack_ints, unpack_sorted, unpack_table

ORDER = 5
#: Symbols: 0 is the edge of a text, byte b is b + 1.
ALPHABET = 257
QUANTILE = 0.995
SLACK = 1.25
#: Bytes of text whose n-grams one shard answers for, about.
SHARD_BYTES = 64 << 20
#: The last pass shuffles the packed texts in so many parts, one after the other, so that only one part's shuffle files are on disk.
ROUNDS = 3
#: Perplexities are told apart by this many steps for each doubling when the quantile is taken.
STEPS = 1024


def grams(data: np.ndarray, offs: np.ndarray, order: int = ORDER) -> tuple[np.ndarray, np.ndarray]:
    """The number of the n-gram that ends at each byte and at each text's end, and where each text's begin."""
    rows, lead = len(offs) - 1, order - 1
    symbols = np.zeros(len(data) + lead * rows + lead + 1, np.int64)
    row = np.repeat(np.arange(rows), np.diff(offs))
    symbols[np.arange(len(data)) + lead * (row + 1)] = data.astype(np.int64) + 1
    number = np.zeros(len(symbols), np.int64)
    for k in range(order):
        number[lead:] += symbols[lead - k : len(symbols) - k] * ALPHABET**k
    take = np.ones(len(symbols), bool)
    starts = offs[:-1] + lead * np.arange(rows)
    for k in range(lead):  # what leads a text; its first place is also the end of the text before
        take[starts + k] = k == 0
    take[:1] = False
    take[offs[-1] + lead * rows + 1 :] = False
    return number[take], offs + np.arange(rows + 1)


def discounts(t1: int, t2: int, t3: int, t4: int) -> list[float]:
    """What is taken off counts of 1, 2 and more, by how many n-grams were counted once to four times."""
    y = t1 / (t1 + 2 * t2) if t1 + t2 else 0.5
    return [min(0.95 * i, max(0.05, i - (i + 1) * y * b / a if a else 0.5 * i)) for i, a, b in ((1, t1, t2), (2, t2, t3), (3, t3, t4))]


def count_joins(counts: DataFrame, scratch: Scratch, order: int = ORDER) -> list[tuple[DataFrame, DataFrame]]:
    """For each order from 1 up: (gram, share), its discounted share within its context, and (context, weight), the context's weight for the order below.

    The highest order is counted by occurrences, the others by the number of
    different symbols that precede.
    """
    out, have = [], counts
    for k in range(order, 0, -1):
        have = scratch.save(have, f"counts-{k}")
        sizes = have.agg(*[F.count_if(F.col("n") == i).alias(f"t{i}") for i in (1, 2, 3, 4)]).first()
        cut = discounts(*(sizes[f"t{i}"] or 0 for i in (1, 2, 3, 4)))
        discount = F.when(F.col("n") == 1, cut[0]).when(F.col("n") == 2, cut[1]).otherwise(cut[2])
        keyed = have.withColumn("context", F.floor(F.col("gram") / ALPHABET))
        contexts = scratch.save(keyed.groupBy("context").agg(F.sum("n").alias("total"), F.sum(discount).alias("saved")), f"contexts-{k}")
        shares = keyed.join(contexts, "context").select("gram", ((F.col("n") - discount) / F.col("total")).alias("share"))
        out.append((shares, contexts.select("context", (F.col("saved") / F.col("total")).alias("weight"))))
        have = have.groupBy((F.col("gram") % ALPHABET ** (k - 1)).alias("gram")).agg(F.count("*").alias("n"))
    return out[::-1]


def probabilities(asked: DataFrame, orders: list[tuple[DataFrame, DataFrame]], scratch: Scratch) -> DataFrame:
    """(gram, p): the interpolated probability of each distinct n-gram of the highest order that is asked for."""
    suffixes = [asked]
    for k in range(len(orders) - 1, 0, -1):
        suffixes.append(scratch.save(suffixes[-1].select((F.col("gram") % ALPHABET**k).alias("gram")).distinct(), f"asked-{k}"))
    below = None
    for k, ((shares, weights), wanted) in enumerate(zip(orders, reversed(suffixes), strict=True), 1):
        rows = wanted.select("gram", F.floor(F.col("gram") / ALPHABET).alias("context"), (F.col("gram") % ALPHABET ** (k - 1)).alias("suffix"))
        rows = rows.join(shares, "gram", "left").join(weights, "context", "left")
        rows = rows.withColumn("low", F.lit(1 / ALPHABET)) if below is None else rows.join(below.select(F.col("gram").alias("suffix"), F.col("p").alias("low")), "suffix")
        below = scratch.save(rows.select("gram", (F.coalesce("share", F.lit(0.0)) + F.coalesce("weight", F.lit(1.0)) * F.col("low")).alias("p")), f"probabilities-{k}")
    return below


def trusted_ids(labels: DataFrame) -> DataFrame:
    return labels.where("quality = 1 and coalesce(toxic, 0) = 0 and doc_id is not null").select(F.col("doc_id").cast("long").alias("doc_id")).distinct()


def held_out() -> F.Column:
    """A quarter of the ids, by a hash: the model isn't trained on these, and the thresholds are taken from them."""
    return F.pmod(F.xxhash64(F.lit("held out"), "doc_id"), F.lit(4)) == 0


def _ids(batches):
    for b in batches:
        for number, packed in zip(b["batch"].to_pylist(), b["packed"], strict=True):
            ids = unpack_table(packed.as_py())["doc_id"].combine_chunks()
            yield pa.RecordBatch.from_arrays([pa.array([number] * len(ids), pa.int64()), ids if isinstance(ids, pa.Array) else pa.concat_arrays(ids.chunks)], names=["batch", "doc_id"])


def _count_own(held: pa.Table, own: pa.Table) -> pa.Table:
    """Distinct n-grams of those of a batch's texts that it is told, with their counts."""
    seen, n = np.zeros(0, np.int64), np.zeros(0, np.int64)
    if held.num_rows and own.num_rows:
        docs = unpack_table(held["packed"][0].as_py())
        texts = docs["text"].filter(pc.is_in(docs["doc_id"], pc.unique(own["doc_id"].combine_chunks())))
        seen, place = K.distinct(np.concatenate([np.zeros(0, np.int64), *(grams(data, offs)[0] for _, _, data, offs in K.blocks(texts))]))
        n = np.bincount(place, minlength=len(seen))
    return pa.table({"gram": pa.array(seen, pa.int64()), "n": pa.array(n, pa.int64())})


def training_counts(held: DataFrame, labels: DataFrame, scratch: Scratch) -> DataFrame:
    """(gram, n): the n-grams of all trusted documents that aren't held out; the batches are told which these are, so no text is shuffled but packed."""
    trusted = trusted_ids(labels).where(~held_out())
    own = scratch.save(held.mapInArrow(_ids, "batch long, doc_id long").join(trusted, "doc_id", "left_semi").select("batch", "doc_id"), "training")
    counted = held.groupBy("batch").cogroup(own.groupBy("batch")).applyInArrow(_count_own, "gram long, n long")
    return counted.groupBy("gram").agg(F.sum("n").alias("n"))


def _lists(shards: int):
    """A batch's distinct n-grams as a sorted list for each shard."""

    def ask(batches):
        for b in batches:
            for number, packed in zip(b["batch"].to_pylist(), b["packed"], strict=True):
                lists = _dealt(unpack_table(packed.as_py())["text"], shards)[0]
                yield pa.RecordBatch.from_arrays([pa.array([number] * len(lists), pa.int64()), pa.array([s for s, _ in lists], pa.int64()), pa.array([pack_sorted(x) for _, x in lists], pa.binary())], names=["batch", "shard", "grams"])

    return ask


def _dealt(texts: pa.ChunkedArray, shards: int) -> tuple[list[tuple[int, np.ndarray]], np.ndarray, np.ndarray]:
    """(shard, sorted n-grams) of a batch, the place among all these of each n-gram of its texts, and the texts' sizes."""
    numbers, counts = [], [np.zeros(0, np.int64)]
    for _, _, data, offs in K.blocks(texts):
        number, first = grams(data, offs)
        numbers.append(number)
        counts.append(np.diff(first))
    distinct, place = K.distinct(np.concatenate(numbers) if numbers else np.zeros(0, np.int64))
    shard = shard_of(K.mix64(distinct.astype(np.uint64)), shards)
    order = np.argsort(shard, kind="stable")
    which, cuts = K.cuts_of(shard[order])
    at = np.empty(len(order), np.int64)
    at[order] = np.arange(len(order))
    return [(s, distinct[order[a:b]]) for s, a, b in zip(which.tolist(), cuts[:-1].tolist(), cuts[1:].tolist(), strict=True)], at[place], np.concatenate(counts)


def _distinct(lists: pa.Table) -> pa.Table:
    every = np.unique(np.concatenate([unpack_sorted(b) for b in lists["grams"].to_pylist()]))
    return pa.table({"gram": pa.array(every.astype(np.int64))})


def _reply(lists: pa.Table, known: pa.Table) -> pa.Table:
    gram = known["gram"].to_numpy()
    order = np.argsort(gram)
    gram, bits = gram[order], np.log2(known["p"].to_numpy()[order]).astype(np.float32)
    out = [pack_ints(bits[np.searchsorted(gram, unpack_sorted(b).astype(np.int64))]) for b in lists["grams"].to_pylist()]
    return pa.table({"batch": lists["batch"], "shard": lists["shard"], "bits": pa.array(out, pa.binary())})


_SCORES = "doc_id long, lang string, n_bytes long, perplexity double"


def _scorer(shards: int):
    def score(held: pa.Table, replies: pa.Table) -> pa.Table:
        docs = unpack_table(held["packed"][0].as_py())
        _, place, sizes = _dealt(docs["text"], shards)
        own = sorted(zip(replies["shard"].to_pylist(), replies["bits"].to_pylist(), strict=True))
        bits = np.concatenate([unpack_ints(b, np.float32) for _, b in own])[place].astype(np.float64)
        worth = np.exp2(-np.add.reduceat(bits, np.cumsum(sizes) - sizes) / sizes)
        return pa.table({"doc_id": docs["doc_id"], "lang": docs["lang"], "n_bytes": pa.array(sizes - 1), "perplexity": pa.array(worth)})

    return score


def score_perplexity(docs: DataFrame, labels: DataFrame, scratch: Scratch, batch_bytes: int = BATCH_BYTES, shard_bytes: int = SHARD_BYTES) -> DataFrame:
    """doc_id, lang, n_bytes, perplexity by the model of the trusted documents; without any, every symbol is as likely."""
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("lang").cast("string").alias("lang"), F.col("text").cast("string").alias("text"))
    dealt = Batches(scratch, texts, batch_bytes)
    shards = max(1, math.ceil(dealt.bytes / shard_bytes))
    held = dealt.table.select("batch", "packed")
    orders = count_joins(training_counts(held, labels, scratch), scratch)
    lists = scratch.save(held.mapInArrow(_lists(shards), "batch long, shard long, grams binary"), "lists")
    asked = scratch.save(lists.groupBy("shard").applyInArrow(_distinct, "gram long"), "asked")
    known = probabilities(asked, orders, scratch)
    known = known.mapInArrow(_with_shard(shards), "gram long, p double, shard long")
    replies = scratch.save(lists.groupBy("shard").cogroup(known.groupBy("shard")).applyInArrow(_reply, "batch long, shard long, bits binary"), "replies")
    scratch.keep_only("batches", "replies")
    part = F.pmod(F.xxhash64("batch"), F.lit(ROUNDS))
    scores = []
    for k in range(ROUNDS):
        told = held.where(part == k).groupBy("batch").cogroup(replies.where(part == k).groupBy("batch"))
        scores.append(scratch.save(told.applyInArrow(_scorer(shards), _SCORES), f"scores-{k}"))
    return reduce(DataFrame.unionAll, scores)


def _with_shard(shards: int):
    def add(batches):
        for b in batches:
            gram = b.column(0)
            yield pa.RecordBatch.from_arrays([gram, b.column(1), pa.array(shard_of(K.mix64(gram.to_numpy().astype(np.uint64)), shards))], names=["gram", "p", "shard"])

    return add


def thresholds(scores: DataFrame, labels: DataFrame, quantile: float, slack: float) -> DataFrame:
    """(of, threshold) by language, from counts of perplexities by small steps, so it is the same however the rows are dealt."""
    step = F.floor(F.log2("perplexity") * STEPS)
    counts = scores.where("n_bytes > 0").join(trusted_ids(labels).where(held_out()), "doc_id", "left_semi").groupBy(F.col("lang").alias("of"), step.alias("step")).agg(F.count("*").alias("n"))
    w = Window.partitionBy("of")
    ranked = counts.select("of", "step", F.sum("n").over(w.orderBy("step")).alias("upto"), F.sum("n").over(w).alias("all"))
    return ranked.where(F.col("upto") >= quantile * F.col("all")).groupBy("of").agg((F.pow(F.lit(2.0), (F.min("step") + 1) / STEPS) * slack).alias("threshold"))


def judge_perplexity(docs: DataFrame, labels: DataFrame, quantile: float = QUANTILE, slack: float = SLACK, batch_bytes: int = BATCH_BYTES, shard_bytes: int = SHARD_BYTES) -> DataFrame:
    """doc_id, lang, n_bytes, perplexity, threshold, kept for each row of ``docs`` (doc_id, text, lang; other columns are ignored).

    A null text is empty; an empty text is judged by its end alone and kept.
    The threshold of a language is the quantile over all its trusted documents
    that the model isn't trained on, to a 1,024th of a doubling, times the
    slack; a language without such documents has none and is kept whole.  A null language is a language.
    Without trusted documents every perplexity is the number of symbols.
    """
    scratch = Scratch(docs.sparkSession, "perplexity")
    scores = score_perplexity(docs, labels, scratch, batch_bytes, shard_bytes)
    usual = thresholds(scores, labels, quantile, slack)
    out = scores.join(usual, F.col("lang").eqNullSafe(F.col("of")), "left").drop("of")
    return out.withColumn("kept", (F.col("n_bytes") == 0) | F.col("threshold").isNull() | (F.col("perplexity") <= F.col("threshold")))
