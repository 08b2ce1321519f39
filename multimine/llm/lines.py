"""Quality of documents by labelling their lines.

A linear-chain conditional random field marks each line as content or
boilerplate; Viterbi decoding gives the best marks of a whole document, and the
share of its words in content lines decides.  Plain counts over the document
(short, or mostly repeated) reject before that.

A line is known by its marks, yes or no each, so it is one small number.  The
field is trained on all runs of lines of all labelled documents: of good ones,
of bad ones, and of a good one with a run of a bad one put in, which shows how
often marks change.  Equal runs are counted; the likelihood and its gradient are
summed where the runs lie.
"""

from __future__ import annotations

from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels as K
from .common import Scratch

#: Lines of a training run; different runs that one row of the training table holds, about; lines whose sums are made at once.
RUN_LINES, PART_RUNS, CHUNK_LINES = 32, 8192, 1 << 16
KEEP_QUANTILE, CONTENT_SHARE = 0.002, 0.5
#: Content shares are told apart by this many steps when the quantile is taken.
SHARE_STEPS = 1 << 16
MIN_WORDS, MAX_REPEAT_PERCENT = 50, 50
REPEAT_WINDOW = 3
FEATURES = 13


def _lut(chars: bytes) -> np.ndarray:
    out = np.zeros(256, bool)
    out[list(chars)] = True
    return out


_SYMBOL, _BANG, _PIPE, _DIGIT = _lut(b"#*$%&|<>"), _lut(b"!"), _lut(b"|"), _lut(b"0123456789")
_UPPER, _LETTER = _lut(bytes(range(65, 91))), _lut(bytes([*range(65, 91), *range(97, 123)]))
_HEAD = K.SPACED & ~_lut(bytes(range(0x80, 0xC0)))
_CLOSING = _lut(b".!?")


class Block(NamedTuple):
    """Counts of each row, and the lines of all rows with their marks as bits."""

    words: np.ndarray
    word_chars: np.ndarray
    symbols: np.ndarray
    dup_lines: np.ndarray
    repeat_words: np.ndarray
    line_first: np.ndarray
    line_words: np.ndarray
    marks: np.ndarray


def _sums(marks: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    total = np.concatenate([[0], np.cumsum(marks, dtype=np.int64)])
    return total[bounds]


def read_block(data: np.ndarray, offs: np.ndarray) -> Block:
    starts, ends, first = K.find_words(data, offs)
    words = K.word_hashes(data, starts, ends, fold=False)
    row = K.row_of_word(first)
    windows = K.window_hashes(words, REPEAT_WINDOW)
    at = np.flatnonzero(K.window_fits(first, REPEAT_WINDOW))
    _, inverse, counts = np.unique(K.mix64(windows[at] + row[at].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)), return_inverse=True, return_counts=True)
    repeated = K.covered(np.zeros(len(words), bool), at[counts[inverse] > 1], REPEAT_WINDOW)

    breaks = np.flatnonzero(data == 10)
    line_starts = np.sort(np.concatenate([offs[:-1], breaks + 1]), kind="stable")
    # a row's lines: its start and what follows each of its line breaks
    inside = np.searchsorted(breaks, offs)
    line_first = np.arange(len(offs)) + inside
    line_row = np.repeat(np.arange(len(offs) - 1), np.diff(line_first))
    line_ends = np.empty(len(line_starts), np.int64)
    line_ends[:-1] = line_starts[1:] - 1
    last = line_first[1:] - 1
    line_ends[last] = offs[1:]
    bounds = np.searchsorted(starts, line_starts)
    per_line = np.searchsorted(starts, line_ends) - bounds
    keys = K.mix64(K.word_hashes(data, line_starts, line_ends, fold=False) + line_row.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    full = np.flatnonzero(per_line > 0)
    dup = np.ones(len(line_starts), bool)
    _, one = np.unique(keys[full], return_index=True)
    dup[full[one]] = False
    dup[per_line == 0] = False

    def of_lines(lut):
        total = np.concatenate([[0], np.cumsum(lut[data], dtype=np.int32 if len(data) < 1 << 31 else np.int64)])
        return total[line_ends] - total[line_starts]

    n = np.maximum(per_line, 1)
    symbol, letters = of_lines(_SYMBOL), of_lines(_LETTER)
    again = np.concatenate([[0], np.cumsum(repeated)])
    again = again[np.searchsorted(starts, line_ends)] - again[bounds]
    closing = np.zeros(len(line_starts), bool)
    has = np.flatnonzero(line_ends > line_starts)
    closing[has] = _CLOSING[data[line_ends[has] - 1]]
    marks = np.zeros(len(n), np.uint16)
    for bit, mark in enumerate((
        np.ones(len(n), bool), per_line == 0, symbol > 0.15 * n, symbol > 0.5 * n, (of_lines(_UPPER) > 0.6 * letters) & (letters >= 4), of_lines(_BANG) > 0.3 * n, of_lines(_PIPE) > 0.2 * n,
        again > 0.5 * n, (per_line > 0) & (per_line <= 3), per_line >= 12, closing, dup, of_lines(_DIGIT) > 0.3 * np.maximum(line_ends - line_starts, 1))):
        marks |= mark.astype(np.uint16) << np.uint16(bit)
    dup_lines = np.diff(_sums(dup, line_first))
    return Block(np.diff(first), np.diff(_sums(_HEAD[data], offs)), np.diff(_sums(_SYMBOL[data], offs)), dup_lines, np.diff(_sums(repeated, first)), line_first, per_line, marks)


class LineField(NamedTuple):
    """Weights of the field: of marks by state (0 boilerplate, 1 content), of transitions, and the content share asked for."""

    emit: np.ndarray
    move: np.ndarray
    share: float


#: The marks of every possible line.
_ALL_MARKS = (np.arange(1 << FEATURES)[:, None] >> np.arange(FEATURES) & 1).astype(np.float64)
#: Lines that are decoded one after the other; longer texts are cut into pieces of as many, which are decoded side by side.
PIECE_LINES = 512


def decode(field: LineField, scores: np.ndarray, line_first: np.ndarray) -> np.ndarray:
    """Best state of each line.

    All pieces of all rows advance together, line by line, for either state
    before the piece; then the pieces of a row are joined in order, and the
    states are read off from the end of each piece.
    """
    counts = np.diff(line_first)
    pieces = -(-counts // PIECE_LINES)
    piece_first = np.concatenate([[0], np.cumsum(pieces)])
    row = np.repeat(np.arange(len(counts)), pieces)
    number = np.arange(len(row)) - piece_first[row]
    begin = line_first[row] + number * PIECE_LINES
    lengths = np.minimum(PIECE_LINES, line_first[row + 1] - begin)
    by = np.argsort(-lengths, kind="stable")
    starts, sizes, head = begin[by], lengths[by], number[by] == 0
    best = np.zeros((len(by), 2, 2))
    back = np.zeros((len(scores), 2, 2), np.int8)
    longest = int(sizes[0]) if len(sizes) else 0
    live = np.searchsorted(-sizes, -np.arange(1, longest + 1), "right")
    for t in range(longest):
        m = int(live[t])
        at = starts[:m] + t
        if t == 0:
            best[:m] = scores[at][:, None, :] + np.where(head[:m, None, None], 0, field.move)
        else:
            step = best[:m, :, :, None] + field.move
            back[at] = step.argmax(axis=2)
            best[:m] = step.max(axis=2) + scores[at][:, None, :]
    through = np.empty_like(best)
    through[by] = best
    # the best end of each piece, and the state before it that leads there
    most = int(pieces.max(initial=0))
    value, entry = np.zeros((len(counts), 2)), np.zeros((len(row), 2), np.int8)
    for k in range(most):
        rows = np.flatnonzero(pieces > k)
        p = piece_first[rows] + k
        step = value[rows][:, :, None] + through[p]
        entry[p] = step.argmax(axis=1)
        value[rows] = step.max(axis=1)
    last, before, now = np.zeros(len(row), np.int8), np.zeros(len(row), np.int8), value.argmax(axis=1).astype(np.int8)
    for k in range(most - 1, -1, -1):
        rows = np.flatnonzero(pieces > k)
        p = piece_first[rows] + k
        last[p] = now[rows]
        before[p] = now[rows] = entry[p, now[rows]]
    state, now, before = np.zeros(len(scores), np.int8), last[by], before[by]
    for t in range(longest - 1, -1, -1):
        m = int(live[t])
        at = starts[:m] + t
        state[at] = now[:m]
        now[:m] = back[at, before[:m], now[:m]]
    return state


def content_share(field: LineField, block: Block) -> np.ndarray:
    """Share of each row's words that stand in content lines; 0 without words."""
    state = decode(field, (_ALL_MARKS @ field.emit.T)[block.marks], block.line_first)
    total = np.concatenate([[0], np.cumsum(block.line_words * state)])
    return np.diff(total[block.line_first]) / np.maximum(block.words, 1)


def gradient(emit: np.ndarray, move: np.ndarray, kinds: np.ndarray, x: np.ndarray, y: np.ndarray, live: np.ndarray, weight: np.ndarray) -> tuple[float, np.ndarray, np.ndarray]:
    """The weighted log-likelihood of the states ``y`` of padded sequences, and its gradient by ``emit`` and ``move``, by the forward and backward sums.

    kinds: for each line the row of ``x`` that holds its marks.
    """
    s = (x @ emit.T)[kinds]
    longest = s.shape[1]
    forward, norm = np.zeros_like(s), np.zeros(live.shape)
    for t in range(longest):
        a = s[:, t] if t == 0 else s[:, t] + _log_sum(forward[:, t - 1, :, None] + move, 1)
        norm[:, t] = _log_sum(a, 1)
        forward[:, t] = np.where(live[:, t, None], a - norm[:, t, None], forward[:, t - 1] if t else a)
    backward = np.zeros_like(s)
    for t in range(longest - 2, -1, -1):
        b = _log_sum(move + (s[:, t + 1] + backward[:, t + 1])[:, None, :], 2) - norm[:, t + 1, None]
        backward[:, t] = np.where(live[:, t + 1, None], b, 0)
    p = np.exp(forward + backward)
    p /= p.sum(axis=2, keepdims=True)
    target = np.eye(2)[y]
    pair = (live[:, 1:] & live[:, :-1]) * weight[:, None]
    both = forward[:, :-1, :, None] + move + (s[:, 1:] + backward[:, 1:])[:, :, None, :] - norm[:, 1:, None, None]
    both = np.exp(np.minimum(both, 0))
    both /= np.maximum(both.sum(axis=(2, 3), keepdims=True), 1e-300)
    moved = np.eye(4)[y[:, :-1] * 2 + y[:, 1:]].reshape(*pair.shape, 2, 2)
    value = ((target * s).sum(axis=2) * live).sum(axis=1) + (move[y[:, :-1], y[:, 1:]] * (live[:, 1:] & live[:, :-1])).sum(axis=1) - (norm * live).sum(axis=1)
    miss = (target - p) * (live * weight[:, None])[:, :, None]
    off = np.stack([np.bincount(kinds.ravel(), miss[:, :, i].ravel(), len(x)) for i in (0, 1)], axis=1)
    return float(value @ weight), off.T @ x, np.einsum("il,ilab->ab", pair, moved - both)


class Runs(NamedTuple):
    """Different runs of lines, one behind the other: marks and states of all lines, lines of each run, how often it occurs and its kind (0 good, 1 bad, 2 a good one with a bad one inside)."""

    marks: np.ndarray
    states: np.ndarray
    sizes: np.ndarray
    counts: np.ndarray
    kinds: np.ndarray


_RUNS = {"marks": "<u2", "states": "<u1", "sizes": "<i4", "counts": "<i8", "kinds": "<u1"}


def training_runs(good: list[np.ndarray], bad: list[np.ndarray], n_good: list[int], n_bad: list[int]) -> Runs:
    """The runs of both kinds, and every good run with a bad one put into its middle, over and over until every bad one has been put somewhere."""
    ones, zeros = (lambda r: np.ones(len(r), np.uint8)), (lambda r: np.zeros(len(r), np.uint8))
    runs = [(r, ones(r), n, 0) for r, n in zip(good, n_good, strict=True)] + [(r, zeros(r), n, 1) for r, n in zip(bad, n_bad, strict=True)]
    for i in range(max(len(good), len(bad)) if good and bad else 0):
        r, b, n = good[i % len(good)], bad[i % len(bad)], n_good[i] if i < len(good) else n_bad[i]
        half = len(r) // 2
        runs.append((np.concatenate([r[:half], b, r[half:]]), np.concatenate([ones(r[:half]), zeros(b), ones(r[half:])]), n, 2))
    return Runs(*(np.concatenate([r[i] for r in runs]).astype(_RUNS[n]) for i, n in enumerate(("marks", "states"))), *(np.array(x, _RUNS[n]) for n, x in (("sizes", [len(r[0]) for r in runs]), ("counts", [r[2] for r in runs]), ("kinds", [r[3] for r in runs]))))


def totals_of(runs: Runs) -> np.ndarray:
    """Occurrences of each kind."""
    return np.bincount(runs.kinds, runs.counts, 3).astype(np.int64)


_WEIGHTS = 2 * FEATURES + 4


def _split(q: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    return q[: 2 * FEATURES].reshape(2, FEATURES), q[2 * FEATURES :].reshape(2, 2)


def slope(runs: Runs, totals: np.ndarray, q: np.ndarray) -> np.ndarray:
    """The weighted log-likelihood of the runs, then its gradient; runs of like length are summed together."""
    emit, move = _split(q)
    out = np.zeros(1 + _WEIGHTS)
    weight = np.array([0.4, 0.4, 0.2])[runs.kinds] * runs.counts / totals[runs.kinds] / runs.sizes
    first = np.cumsum(runs.sizes, dtype=np.int64) - runs.sizes
    by = np.argsort(runs.sizes, kind="stable")
    at = 0
    while at < len(by):
        some = by[at : at + max(1, CHUNK_LINES // int(runs.sizes[by[at]]))]
        some = some[: max(1, CHUNK_LINES // int(runs.sizes[some[-1]]))]
        at += len(some)
        line = np.arange(int(runs.sizes[some[-1]]))
        live = line < runs.sizes[some][:, None]
        place = np.where(live, first[some][:, None] + line, first[some][:, None])
        seen, kinds = np.unique(runs.marks[place], return_inverse=True)
        value, g_emit, g_move = gradient(emit, move, kinds.reshape(live.shape), _ALL_MARKS[seen], np.where(live, runs.states[place], 0).astype(np.int64), live, weight[some])
        out += np.concatenate([[value], g_emit.ravel(), g_move.ravel()])
    return out


def climb(slope_at, rounds: int = 100, decay: float = 1e-3, enough: float = 1e-5, memory: int = 8) -> LineField:
    """The weights of the largest likelihood less ``decay`` times half their squares: limited-memory BFGS, with steps halved until they gain.

    slope_at: gives the likelihood and its gradient at some weights; it is
    called ``rounds`` times at most.
    """
    def worth(q):
        x = slope_at(q)
        return decay / 2 * (q @ q) - x[0], decay * q - x[1:]

    q = np.zeros(_WEIGHTS)
    now, g = worth(q)
    calls, steps = 1, []
    while calls < rounds and np.abs(g).max() > enough:
        d, back = -g, []
        for s, y in reversed(steps):
            back.append((s @ d) / (s @ y))
            d = d - back[-1] * y
        if steps:
            s, y = steps[-1]
            d = d * (s @ y) / (y @ y)
        for (s, y), a in zip(steps, reversed(back), strict=True):
            d = d + s * (a - (y @ d) / (s @ y))
        size = 1.0 if steps else 1 / max(1.0, np.abs(g).sum())
        while calls < rounds:
            calls += 1
            after, h = worth(q + size * d)
            if after <= now + 1e-4 * size * (g @ d):
                break
            size /= 2
        else:
            break
        if (size * d) @ (h - g) > 0:
            steps = [*steps, (size * d, h - g)][-memory:]
        q, now, g = q + size * d, after, h
    return LineField(*_split(q), CONTENT_SHARE)


def train(good: list[np.ndarray], bad: list[np.ndarray], rounds: int = 100, decay: float = 1e-3) -> LineField | None:
    """Fit the field on the marks of runs of lines, in this process; None unless there are runs of both kinds."""
    if not good or not bad:
        return None
    runs = training_runs(good, bad, [1] * len(good), [1] * len(bad))
    totals = totals_of(runs)
    return climb(lambda q: slope(runs, totals, q), rounds, decay)


def _log_sum(x: np.ndarray, axis: int) -> np.ndarray:
    top = x.max(axis=axis, keepdims=True)
    return (top + np.log(np.exp(x - top).sum(axis=axis, keepdims=True))).squeeze(axis)


_MARKED = "doc_id long, words long, failed boolean, line_words binary, marks binary"


def _failed(b: Block) -> np.ndarray:
    return (b.words < MIN_WORDS) | (100 * b.repeat_words > MAX_REPEAT_PERCENT * b.words)


def _mark(batches):
    """A document as its lines' marks and words, a few bytes for each line."""
    for batch in batches:
        for row, end, data, offs in K.blocks(batch.column(1)):
            b = read_block(data, offs)
            cuts = list(zip(b.line_first[:-1].tolist(), b.line_first[1:].tolist(), strict=True))
            lists = [pa.array([x[i:j].tobytes() for i, j in cuts], pa.binary()) for x in (b.line_words.astype("<i4"), b.marks.astype("<u2"))]
            yield pa.RecordBatch.from_arrays([batch.column(0).slice(row, end - row), pa.array(b.words.astype(np.int64)), pa.array(_failed(b)), *lists], names=["doc_id", "words", "failed", "line_words", "marks"])


def _runs(batches):
    """All runs of a document's lines: (good, marks)."""
    wide = 2 * RUN_LINES
    for batch in batches:
        runs = [(g, m[at : at + wide]) for g, m in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True) for at in range(0, len(m), wide)]
        for at in range(0, len(runs), 10_000):
            part = runs[at : at + 10_000]
            yield pa.RecordBatch.from_arrays([pa.array([g for g, _ in part], pa.bool_()), pa.array([m for _, m in part], pa.binary())], names=["good", "marks"])


def _part(rows: pa.Table) -> pa.Table:
    """A part of the different runs as one row, in an order that doesn't depend on how they came."""
    every = sorted(zip(rows["good"].to_pylist(), rows["marks"].to_pylist(), rows["n"].to_pylist(), strict=True))
    both = [[(np.frombuffer(m, "<u2"), n) for good, m, n in every if good == which] for which in (True, False)]
    runs = training_runs(*([r for r, _ in x] for x in both), *([n for _, n in x] for x in both))
    own = {"part": pa.array([rows["part"][0].as_py()], pa.int64()), "totals": pa.array([totals_of(runs).tolist()], pa.list_(pa.int64()))}
    return pa.table(own | {n: pa.array([x.tobytes()], pa.binary()) for n, x in zip(_RUNS, runs, strict=True)})


def _slopes(totals: np.ndarray, q: np.ndarray):
    def add(batches):
        for batch in batches:
            for row in batch.to_pylist():
                runs = Runs(*(np.frombuffer(row[n], kind) for n, kind in _RUNS.items()))
                yield pa.RecordBatch.from_arrays([pa.array([row["part"]], pa.int64()), pa.array([slope(runs, totals, q).tolist()], pa.list_(pa.float64()))], names=["part", "sums"])

    return add


def _shares(field: LineField):
    """The content share of documents that are known by their lines, as a step."""
    def judge(batches):
        for batch in batches:
            words, line_words, marks = (batch.column(i).to_pylist() for i in range(3))
            for at in range(0, len(words), 2000):
                own = [np.frombuffer(x, "<u2") for x in marks[at : at + 2000]]
                first = np.concatenate([[0], np.cumsum([len(x) for x in own])])
                none = np.zeros(0, np.int64)
                block = Block(np.array(words[at : at + 2000]), none, none, none, none, first, np.frombuffer(b"".join(line_words[at : at + 2000]), "<i4"), np.concatenate(own))
                yield pa.RecordBatch.from_arrays([pa.array(np.floor(content_share(field, block) * SHARE_STEPS).astype(np.int64))], names=["step"])

    return judge


def low_quantile(steps: DataFrame, quantile: float) -> float | None:
    """The share below which no more than ``quantile`` of the rows (step) lie, to a step: from counts by step, at most SHARE_STEPS + 1."""
    counts = sorted((r.step, r.n) for r in steps.groupBy("step").agg(F.count("*").alias("n")).collect())
    left = int(quantile * (sum(n for _, n in counts) - 1))
    for step, n in counts:
        if left < n:
            return step / SHARE_STEPS
        left -= n
    return None


def fit_lines(docs: DataFrame, labels: DataFrame) -> LineField | None:
    """Train on all runs of lines of all labelled documents; None unless there are some of both qualities.

    Documents become the marks of their lines before they meet the labels, and
    equal runs are counted.  A part of the different runs, by a hash, is a row;
    it also says which bad run is put into which good one.

    The content share asked for is the KEEP_QUANTILE of all labelled good
    documents that pass the counts, CONTENT_SHARE at most and a tenth of it at
    least.
    """
    scratch = Scratch(docs.sparkSession, "lines")
    quality = labels.where("doc_id is not null and quality in (0, 1)").select(F.col("doc_id").cast("long").alias("doc_id"), (F.col("quality") == 1).alias("good")).dropDuplicates(["doc_id"])
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    marked = scratch.save(texts.mapInArrow(_mark, _MARKED).where("words > 0").join(quality, "doc_id"), "marked")
    runs = scratch.save(marked.select("good", "marks").mapInArrow(_runs, "good boolean, marks binary").groupBy("good", "marks").agg(F.count("*").alias("n")), "runs")
    many = {r.good: r.n for r in runs.groupBy("good").agg(F.count("*").alias("n")).collect()}
    if len(many) < 2:
        scratch.keep_only()
        return None
    dealt = runs.withColumn("part", F.pmod(F.xxhash64("marks"), F.lit(-(-sum(many.values()) // PART_RUNS))))
    parts = scratch.save(dealt.groupBy("part").applyInArrow(_part, "part long, totals array<long>, " + ", ".join(f"{n} binary" for n in _RUNS)), "parts")
    totals = np.array(parts.agg(*(F.sum(F.col("totals")[k]) for k in range(3))).first(), np.int64)

    def slope_at(q: np.ndarray) -> np.ndarray:
        return np.sum([r.sums for r in sorted(parts.mapInArrow(_slopes(totals, q), "part long, sums array<double>").collect())], axis=0)

    field = climb(slope_at)
    steps = marked.where("good and not failed").select("words", "line_words", "marks").mapInArrow(_shares(field), "step long")
    least = low_quantile(steps, KEEP_QUANTILE)
    scratch.keep_only()
    return field._replace(share=max(0.1 * CONTENT_SHARE, min(CONTENT_SHARE, CONTENT_SHARE if least is None else least)))


_COUNTS = [("n_words", pa.int64()), ("word_chars", pa.int64()), ("n_symbols", pa.int64()), ("n_dup_lines", pa.int64()), ("n_repeat_words", pa.int64()), ("content_share", pa.float64()), ("base_failed", pa.bool_()), ("kept", pa.bool_())]
_COUNTS_SQL = {"n_words": "long", "word_chars": "long", "n_symbols": "long", "n_dup_lines": "long", "n_repeat_words": "long", "content_share": "double", "base_failed": "boolean", "kept": "boolean"}
_JUDGED = "doc_id long, " + ", ".join(f"{k} {v}" for k, v in _COUNTS_SQL.items())


def _judge(field: LineField | None, prefix: str = ""):
    def judge(batches):
        for batch in batches:
            columns = {n: [] for n, _ in _COUNTS}
            for _, _, data, offs in K.blocks(batch.column(batch.num_columns - 1)):
                b = read_block(data, offs)
                share = content_share(field, b) if field else np.ones(len(offs) - 1)
                failed = _failed(b)
                kept = ~failed & (share >= (field.share if field else 0))
                for n, v in zip(columns, (b.words, b.word_chars, b.symbols, b.dup_lines, b.repeat_words, share, failed, kept), strict=True):
                    columns[n].append(v)
            made = [pa.array(np.concatenate(columns[n]) if columns[n] else [], k) for n, k in _COUNTS]
            keep = [batch.column(i) for i in range(batch.num_columns - 1)]
            yield pa.RecordBatch.from_arrays([*keep, *made], names=[*batch.schema.names[:-1], *(prefix + n for n, _ in _COUNTS)])

    return judge


def judge_lines(docs: DataFrame, field: LineField | None) -> DataFrame:
    """doc_id, counts, content_share, base_failed and kept for each row of ``docs`` (doc_id, text; other columns are ignored).

    A null text has no words and fails.  Without a field (no labels of both
    kinds) the counts alone decide.  Repeated rows are judged alike.
    """
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return texts.mapInArrow(_judge(field), _JUDGED)


def keep_good(docs: DataFrame, field: LineField | None) -> DataFrame:
    """The rows of ``docs`` that are kept, with their columns."""
    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema.fields), *(f"__mm_{k} {v}" for k, v in _COUNTS_SQL.items())])
    judged = docs.select(*docs.columns, F.col("text").cast("string").alias("__mm_text")).mapInArrow(_judge(field, "__mm_"), schema)
    return judged.where("__mm_kept").select(*docs.columns)
