"""Secrets in texts: patterns, and a character network over further candidates.

Three patterns give findings that always stay.  Every other token of eight
characters and more with letters and digits is a candidate; a small
convolutional network reads all of it with the text before and after it, a long
one in windows that overlap, of which the surest counts.  The network is trained
on findings labelled by the patterns, calibrated on a held-out half, and its
threshold is the highest that keeps a given share of the held-out findings.
"""

from __future__ import annotations

import hashlib
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels as K
from .common import Scratch

# Fixed values of the patterns.
KEYWORDS = (b"password", b"passwd", b"secret", b"token", b"apikey", b"api_key")
ACCESS = b"AKIA"
VALUE_CHARS = b"ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_.=-"
MIN_VALUE, MIN_ACCESS, MIN_HEX = 8, 16, 32
KINDS = ("assign", "access", "hex", "model")

#: Bounds of the training sample: documents that are looked at, about, and windows of findings and of other words that are taken from them, wherever they lie.
SAMPLE_DOCS, SAMPLE_WINDOWS = 100_000, 3000
MIN_CANDIDATE = 8
#: Characters of a window before, inside and after a candidate, and the step of the windows of a longer one.
BEFORE, INSIDE, AFTER, STRIDE = 24, 56, 24, 40
SPAN = BEFORE + INSIDE + AFTER
WIDTH, FILTERS, CLASSES = 5, 16, 48
RECALL = 0.98


def _lut(chars: bytes) -> np.ndarray:
    out = np.zeros(256, bool)
    out[list(chars)] = True
    return out


_VALUE = _lut(VALUE_CHARS)
_UPPER_DIGIT = _lut(b"ABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789")
_HEX = _lut(b"0123456789abcdef")
#: Characters of candidates.
_TOKEN = _lut(VALUE_CHARS + b"!$%^&*~#?")
_DIGIT = _lut(b"0123456789")
_LETTER = _lut(bytes([*range(65, 91), *range(97, 123)]))
_SEPARATOR = _lut(b":=")
_HEAD = ~_lut(bytes(range(0x80, 0xC0)))

UPPER_CLASS = 28
_CLASS = np.full(256, 1, np.int64)
for _i, _b in enumerate(b"abcdefghijklmnopqrstuvwxyz"):
    _CLASS[_b] = 2 + _i
_CLASS[list(range(65, 91))] = UPPER_CLASS
_CLASS[list(b"0123456789")] = 29
for _i, _b in enumerate(b" \n\"'=:+/_-.,;|#@$&"):
    _CLASS[_b] = 30 + _i % 18


def _runs(mark: np.ndarray, cut: np.ndarray, least: int) -> np.ndarray:
    """(start, end) of the runs of marked bytes of at least ``least`` within rows."""
    if not len(mark):
        return np.zeros((0, 2), np.int64)
    before = np.concatenate([[False], mark[:-1]])
    after = np.concatenate([mark[1:], [False]])
    starts, ends = np.flatnonzero(mark & (~before | cut[:-1])), np.flatnonzero(mark & (~after | cut[1:])) + 1
    long = ends - starts >= least
    return np.stack([starts[long], ends[long]], axis=1)


def _assignments(raw: bytes, lo: int, hi: int, separators: list[int]) -> list[tuple[int, int]]:
    """Byte spans of keyword, separator and value in raw[lo:hi], leftmost first and not overlapping."""
    out, done = [], lo
    for p in separators:
        if p < done:
            continue
        q = p
        while q > done and raw[q - 1] == 32:
            q -= 1
        if q > done and raw[q - 1] in b"\"'":
            q -= 1
        word = raw[max(done, q - 8) : q].lower()
        key = next((k for k in KEYWORDS if word.endswith(k)), None)
        if key is None:
            continue
        v = p + 1
        while v < hi and raw[v] == 32:
            v += 1
        if v < hi and raw[v] in b"\"'":
            v += 1
        e = v
        while e < hi and _VALUE[raw[e]]:
            e += 1
        if e > v:
            if e - v >= MIN_VALUE:
                out.append((q - len(key), e))
            done = e
    return out


def base_spans(data: np.ndarray, offs: np.ndarray) -> list[list[tuple[int, int, int]]]:
    """(start, end, kind) in bytes of each row's findings, by start and kind."""
    raw = data.tobytes()
    cut = np.zeros(len(data) + 1, bool)
    cut[offs] = True
    out = [[] for _ in range(len(offs) - 1)]
    separators = np.flatnonzero(_SEPARATOR[data])
    bounds = np.searchsorted(separators, offs).tolist()
    for r, (a, b) in enumerate(zip(bounds[:-1], bounds[1:], strict=True)):
        if a < b:
            out[r] += [(s, e, 0) for s, e in _assignments(raw, int(offs[r]), int(offs[r + 1]), separators[a:b].tolist())]
    at = raw.find(ACCESS)
    stop = 0
    while at >= 0:
        r = int(np.searchsorted(offs, at, "right")) - 1
        end, limit = at + 4, int(offs[r + 1])
        if end <= limit:
            while end < limit and _UPPER_DIGIT[raw[end]]:
                end += 1
            if end > at + 4:
                stop = end
                if end - at >= MIN_ACCESS:
                    out[r].append((at, end, 1))
        at = raw.find(ACCESS, max(at + 1, stop))
    for s, e in _runs(_HEX[data], cut, MIN_HEX).tolist():
        out[int(np.searchsorted(offs, s, "right")) - 1].append((s, e, 2))
    for spans in out:
        spans.sort(key=lambda x: (x[0], x[2]))
    return out


def candidates(data: np.ndarray, offs: np.ndarray, taken: list[list[tuple[int, int, int]]]) -> np.ndarray:
    """(start, end) in bytes of tokens with a letter and a digit that touch no span in ``taken``; a row's spans come in order."""
    cut = np.zeros(len(data) + 1, bool)
    cut[offs] = True
    runs = _runs(_TOKEN[data], cut, MIN_CANDIDATE)
    digits, letters = (np.concatenate([[0], np.cumsum(lut[data], dtype=np.int64)]) for lut in (_DIGIT, _LETTER))
    runs = runs[(digits[runs[:, 1]] > digits[runs[:, 0]]) & (letters[runs[:, 1]] > letters[runs[:, 0]])]
    spans = np.array(sorted(x[:2] for s in taken for x in s), np.int64).reshape(-1, 2)
    if len(spans) and len(runs):
        used = np.concatenate([[0], np.cumsum(K.covered_ranges(len(data), spans))])
        runs = runs[used[runs[:, 1]] == used[runs[:, 0]]]
    return runs


def windows(data: np.ndarray, offs: np.ndarray, spans: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Character classes around and inside each span, 0 beyond its row, and the span of each window; spans beyond INSIDE take several."""
    many = 1 + np.maximum(0, -(-(spans[:, 1] - spans[:, 0] - INSIDE) // STRIDE))
    owner = np.repeat(np.arange(len(spans)), many)
    start = spans[owner, 0] + STRIDE * (np.arange(len(owner)) - np.repeat(np.cumsum(many) - many, many))
    row = np.searchsorted(offs, spans[owner, 0], "right") - 1
    at = start[:, None] - BEFORE + np.arange(SPAN)
    fine = (at >= offs[row][:, None]) & (at < offs[row + 1][:, None])
    return np.where(fine, _CLASS[data[np.clip(at, 0, max(0, len(data) - 1))]], 0), owner


class CharNet(NamedTuple):
    """Filters over characters, weights of their maxima, calibration (slope, offset), threshold and its precision on the held-out half."""

    filters: np.ndarray
    bias: np.ndarray
    weights: np.ndarray
    offset: float
    slope: float
    shift: float
    threshold: float
    precision: float = 0.0


def _convolve(filters: np.ndarray, x: np.ndarray) -> np.ndarray:
    """filters: (classes, width, filters); x: (samples, length) of classes; one lookup per place and filter tap."""
    n = x.shape[1] - WIDTH + 1
    out = filters[x[:, :n], 0]
    for k in range(1, WIDTH):
        out = out + filters[x[:, k : k + n], k]
    return out


def raw_scores(net: CharNet, x: np.ndarray) -> np.ndarray:
    if not len(x):
        return np.zeros(0)
    out = [np.maximum(_convolve(net.filters, x[i : i + 512]).max(axis=1) + net.bias, 0) @ net.weights + net.offset for i in range(0, len(x), 512)]
    return np.concatenate(out)


def probabilities(net: CharNet, x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(net.slope * raw_scores(net, x) + net.shift, -30, 30)))


def span_probabilities(net: CharNet, data: np.ndarray, offs: np.ndarray, spans: np.ndarray, block: int = 20_000) -> np.ndarray:
    """The surest window's probability for each span."""
    out = np.zeros(len(spans))
    for at in range(0, len(spans), block):
        x, owner = windows(data, offs, spans[at : at + block])
        np.maximum.at(out, owner + at, probabilities(net, x))
    return out


def train(x: np.ndarray, y: np.ndarray, rounds: int = 120, recall: float = RECALL) -> CharNet | None:
    """None unless both labels are there, twice each at least."""
    if min((y == 1).sum(), (y == 0).sum()) < 2:
        return None
    half = np.zeros(len(y), bool)
    for label in (0, 1):
        half[np.flatnonzero(y == label)[::2]] = True
    rng = np.random.default_rng(5)
    p = [rng.normal(0, 0.1, (CLASSES, WIDTH, FILTERS)).astype(np.float32), np.zeros(FILTERS), rng.normal(0, 0.3, FILTERS), np.zeros(1)]
    m = [[np.zeros_like(q), np.zeros_like(q)] for q in p]
    own, target = x[half], y[half].astype(float)
    balance = np.where(target == 1, 0.5 / target.sum(), 0.5 / (1 - target).sum())
    for step in range(1, rounds + 1):
        hidden = _convolve(p[0], own)
        best = hidden.argmax(axis=1)
        top = np.take_along_axis(hidden, best[:, None, :], 1)[:, 0] + p[1]
        act = np.maximum(top, 0)
        prob = 1 / (1 + np.exp(-np.clip(act @ p[2] + p[3], -30, 30)))
        g = (prob - target) * balance
        g_act = g[:, None] * p[2] * (top > 0)
        g_filters = np.zeros_like(p[0])
        for k in range(WIDTH):
            np.add.at(g_filters, (np.take_along_axis(own, best + k, 1), k, np.arange(FILTERS)), g_act)
        for q, d, (a, b) in zip(p, (g_filters + 1e-4 * p[0], g_act.sum(0), act.T @ g, g.sum(keepdims=True)), m, strict=True):
            a += 0.1 * (d - a)
            b += 0.01 * (d * d - b)
            q -= 0.02 * (a / (1 - 0.9**step)) / (np.sqrt(b / (1 - 0.99**step)) + 1e-8)
    net = CharNet(p[0], p[1], p[2], float(p[3][0]), 1.0, 0.0, 0.5)
    score, truth = raw_scores(net, x[~half]), y[~half].astype(float)
    slope, shift = 1.0, 0.0
    for _ in range(50):  # calibration: logistic regression on the held-out scores
        prob = 1 / (1 + np.exp(-np.clip(slope * score + shift, -30, 30)))
        w = prob * (1 - prob) + 1e-6
        h = np.array([[(w * score * score).sum() + 1e-3, (w * score).sum()], [(w * score).sum(), w.sum() + 1e-3]])
        d = np.linalg.solve(h, [((prob - truth) * score).sum() + 1e-3 * (slope - 1), (prob - truth).sum()])
        slope, shift = slope - d[0], shift - d[1]
    net = net._replace(slope=float(slope), shift=float(shift))
    p = probabilities(net, x[~half])
    net = net._replace(threshold=float(np.quantile(p[truth == 1], 1 - recall, method="lower")))
    return net._replace(precision=float(truth[p >= net.threshold].mean()))


def _examples(batches):
    """Windows of findings (again without their keyword, in either case, among other surroundings) and of other words: (label, place, window)."""
    rng = np.random.default_rng(3)
    for batch in batches:
        ids = batch.column(0).to_pylist()
        for row, _, data, offs in K.blocks(batch.column(1)):
            base = base_spans(data, offs)
            found = np.array([x[:2] for s in base for x in s], np.int64).reshape(-1, 2)
            starts, ends, _ = K.find_words(data, offs)
            free = ~K.covered_ranges(len(data), found)
            others = np.stack([starts, ends], axis=1)[(ends - starts >= MIN_CANDIDATE) & free[starts]]
            # a word's place in the sample comes from its document and where it stands there
            doc = np.searchsorted(offs, others[:, 0], "right") - 1
            seed = K.mix64(np.array([hash(i) & 0xFFFFFFFFFFFFFFFF for i in ids[row : row + len(offs) - 1]], np.uint64))
            place_of = lambda spans, d: (K.mix64(seed[d] + (spans[:, 0] - offs[d]).astype(np.uint64)) >> np.uint64(1)).astype(np.int64)
            place = place_of(others, doc)
            few = np.argsort(place, kind="stable")[:SAMPLE_WINDOWS]
            parts = [(0, place[few], *windows(data, offs, others[few]))]
            if len(found):
                doc = np.searchsorted(offs, found[:, 0], "right") - 1
                own = place_of(found, doc)
                parts.append((1, own, *windows(data, offs, found)))
                if len(others):
                    bare = np.stack([np.maximum(found[:, 0], found[:, 1] - 32), found[:, 1]], axis=1)
                    alone, around = windows(data, offs, bare)[0], windows(data, offs, others[rng.integers(0, len(others), len(bare))])
                    around = around[0][np.unique(around[1], return_index=True)[1]]
                    value = np.arange(SPAN) - BEFORE
                    value = (value >= 0) & (value < (bare[:, 1] - bare[:, 0])[:, None])
                    alone = np.where(value, alone, around)
                    raised = np.where(value & (alone >= 2) & (alone < 28) & (rng.random(alone.shape) < 0.4), UPPER_CLASS, alone)
                    each = np.arange(len(bare))
                    parts += [(1, own, alone, each), (1, own, raised, each)]
            for label, at, x, owner in parts:
                for k in range(0, len(x), 1000):
                    part = x[k : k + 1000].astype(np.uint8)
                    yield pa.RecordBatch.from_arrays([pa.array([label] * len(part), pa.int32()), pa.array(at[owner[k : k + 1000]]), pa.array([r.tobytes() for r in part], pa.binary())], names=["label", "place", "x"])


def fit_secrets(docs: DataFrame) -> CharNet | None:
    """Train on a bounded sample of windows from about SAMPLE_DOCS documents, both by hashes.

    Findings are positive, with their surroundings and again with those of
    other words; all other long words are negative.
    """
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    total = texts.count()
    if total > SAMPLE_DOCS:
        texts = texts.where(F.pmod(F.xxhash64(F.lit("secrets"), "doc_id"), F.lit(1 << 30)) < (SAMPLE_DOCS << 30) // total)
    scratch = Scratch(docs.sparkSession, "secretscan")
    examples = scratch.save(texts.mapInArrow(_examples, "label int, place long, x binary"), "examples")
    rows = [r for label in (1, 0) for r in examples.where(F.col("label") == label).orderBy("place", "x").limit(SAMPLE_WINDOWS).select("label", "x").collect()]
    scratch.drop("examples")
    x = np.array([np.frombuffer(r.x, np.uint8) for r in rows], np.int64).reshape(-1, SPAN)
    return train(x, np.array([r.label for r in rows], np.int64))


def _scanner(net: CharNet | None):
    def scan(batches):
        for batch in batches:
            out = {k: [] for k in ("n_assign", "n_access", "n_hex", "base_sha256", "spans")}
            for _, _, data, offs in K.blocks(batch.column(1)):
                base = base_spans(data, offs)
                every = [list(s) for s in base]
                if net is not None and len(data):
                    more = candidates(data, offs, base)
                    if len(more):
                        sure = more[span_probabilities(net, data, offs, more) >= net.threshold]
                        for s, e in sure.tolist():
                            every[int(np.searchsorted(offs, s, "right")) - 1].append((s, e, 3))
                points = np.concatenate([[0], np.cumsum(_HEAD[data], dtype=np.int64)]) if any(every) else None
                for r, (own, whole) in enumerate(zip(base, every, strict=True)):
                    kinds = [x[2] for x in own]
                    for k, name in enumerate(("n_assign", "n_access", "n_hex")):
                        out[name].append(kinds.count(k))
                    zero = int(offs[r])
                    told = [",".join(f"{KINDS[k]}:{points[s] - points[zero]}:{points[e] - points[zero]}" for s, e, k in sorted(x, key=lambda y: (y[0], y[2]))) for x in (own, whole)]
                    out["base_sha256"].append(hashlib.sha256(told[0].encode()).hexdigest())
                    out["spans"].append(told[1])
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(out[k], pa.int64()) for k in ("n_assign", "n_access", "n_hex")), pa.array(out["base_sha256"], pa.string()), pa.array(out["spans"], pa.string())],
                                             names=["doc_id", *out])

    return scan


def find_secrets(docs: DataFrame, net: CharNet | None) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans for each row of ``docs`` (doc_id, text; other columns are ignored).

    Spans are kind:start:end in code points, the end exclusive.  A null text
    is empty.  Without a network only the patterns are used.
    """
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return texts.mapInArrow(_scanner(net), "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string")


def redact(text: str | None, spans: str) -> str | None:
    """``text`` with its spans replaced by asterisks."""
    for s in filter(None, spans.split(",")):
        _, a, b = s.split(":")
        text = text[: int(a)] + "*" * (int(b) - int(a)) + text[int(b) :]
    return text
