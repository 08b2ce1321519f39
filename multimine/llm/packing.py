"""Token sequences of documents that lie near each other on a Hilbert curve.

A document's tokens are hashed into a vector, which is projected to a few
dimensions; the cell of the projection has a place on the Hilbert curve.
Documents are range-sorted by that place, and their tokens are cut into
sequences along the curve.  What a range leaves over is cut at powers of two,
so nothing is padded.
"""

from __future__ import annotations

import json
import math
import os
import re
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels as K
from .common import Scratch

SEQUENCE_TOKENS = 2048
END_ID = 1
HASHED, DIMENSIONS, BITS = 1024, 4, 15
TOKENIZER = "word_bpe_49k.json"
#: Words and pieces whose ids a worker remembers; beyond it the memory starts anew.
REMEMBERED, REMEMBERED_PIECES = 600_000, 1_000_000
RANGE_BYTES = 16 << 20

_plane = np.random.default_rng(7).standard_normal((HASHED, DIMENSIONS))
_HASH_OF_ID = (K.mix64(np.arange(1 << 18, dtype=np.uint64)) % np.uint64(HASHED)).astype(np.int64)
_workers: dict[str, WordIds] = {}


def hilbert_keys(cells: np.ndarray, bits: int = BITS) -> np.ndarray:
    """Place on the Hilbert curve of integer cells (rows; columns are the dimensions)."""
    x = cells.astype(np.int64).T.copy()
    n = len(x)
    q = 1 << (bits - 1)
    while q > 1:
        p = q - 1
        for i in range(n):
            up = (x[i] & q) != 0
            swap = np.where(up, 0, (x[0] ^ x[i]) & p)
            x[0] = np.where(up, x[0] ^ p, x[0] ^ swap)
            x[i] ^= swap
        q >>= 1
    for i in range(1, n):
        x[i] ^= x[i - 1]
    turn = np.zeros_like(x[0])
    q = 1 << (bits - 1)
    while q > 1:
        turn = np.where(x[n - 1] & q, turn ^ (q - 1), turn)
        q >>= 1
    x ^= turn
    key = np.zeros_like(x[0])
    for b in range(bits - 1, -1, -1):
        for i in range(n):
            key = (key << 1) | ((x[i] >> b) & 1)
    return key


def curve_place(ids: list[np.ndarray]) -> np.ndarray:
    """Hilbert key of each document, by its token ids hashed into a vector; without tokens the middle cell."""
    sizes = np.array([len(x) for x in ids], np.int64)
    spot = np.zeros((len(ids), DIMENSIONS))
    full = np.flatnonzero(sizes)
    if len(full):
        rows = _plane[_HASH_OF_ID[np.concatenate(ids) & np.uint32(len(_HASH_OF_ID) - 1)]]
        spot[full] = np.add.reduceat(rows, (np.cumsum(sizes) - sizes)[full]) / np.sqrt(sizes[full])[:, None]
    return hilbert_keys(((np.arctan(spot) / np.pi + 0.5) * ((1 << BITS) - 1)).astype(np.int64))


def _byte_names() -> list[str]:
    """The character that stands for each byte in byte-level vocabularies: printable ones for themselves, others from 256 on."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    others = [b for b in range(256) if b not in plain]
    names = {b: chr(b) for b in plain} | {b: chr(256 + i) for i, b in enumerate(others)}
    return [names[b] for b in range(256)]


_ACCENTED = [chr(c) for c in range(0xC0, 0x100) if c not in (0xD7, 0xF7)]
_LETTERS = "a-z" + "".join(c for c in _ACCENTED if c == c.lower())
#: Words that need no normalisation beyond lower case, and whose pieces are plain to see.
_SIMPLE = re.compile(f"[!-&(-~{''.join(_ACCENTED)}]+")
_PIECES = re.compile(f"[{_LETTERS}]+|[0-9]|[^{_LETTERS}0-9]+")
_NAMES = _byte_names()
_LEVEL = str.maketrans({c: "".join(_NAMES[b] for b in c.encode()) for c in _ACCENTED})


#: The normaliser and splitter that the piecewise path knows, as the tokenizer file states them.
_KNOWN = {
    "normalizer": {"type": "Sequence", "normalizers": [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": "\\s+"}, "content": " "}, {"type": "Lowercase"}]},
    "pre_tokenizer": {"type": "Sequence", "pretokenizers": [
        {"type": "Split", "pattern": {"Regex": "'s|'t|'re|'ve|'m|'ll|'d|[\\p{L}]+|[\\p{N}]|[^\\s\\p{L}\\p{N}]+"}, "behavior": "Removed", "invert": True},
        {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True, "use_regex": False}]},
}


class WordIds:
    """Little-endian ids of texts, of two or four bytes by the vocabulary's size.

    A file with the known normaliser and splitter never makes a piece that spans
    white space: words are remembered, and simple ones go to the tokenizer's
    model piece by piece, those that hold an added token or other characters
    through the whole tokenizer.  Any other file gets whole texts.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.coder = Tokenizer.from_file(path)
        self.model = self.coder.model
        with open(path, encoding="utf-8") as f:
            stated = json.load(f)
        self.wide = self.coder.get_vocab_size(with_added_tokens=True) > 1 << 16
        self.kind = "<u4" if self.wide else "<u2"
        self.added = [t["content"] for t in stated.get("added_tokens") or []]
        self.by_word = all(stated.get(k) == v for k, v in _KNOWN.items()) and not any(x.isspace() for t in self.added for x in t) and not stated.get("truncation")
        self.words: dict[bytes, bytes] = {}
        self.pieces: dict[str, bytes] = {}

    def pack(self, ids: list[int]) -> bytes:
        return np.array(ids, self.kind).tobytes()

    def piece(self, text: str) -> bytes:
        ids = self.pieces.get(text)
        if ids is None:
            if len(self.pieces) >= REMEMBERED_PIECES:
                self.pieces.clear()
            level = text if text.isascii() else text.translate(_LEVEL)
            tokens = [t.id for t in self.model.tokenize(level)]
            ids = self.pieces[text] = struct.pack(f"<{len(tokens)}{'I' if self.wide else 'H'}", *tokens)
        return ids

    def whole(self, texts: list[str]) -> list[bytes]:
        return [self.pack(e.ids) for e in self.coder.encode_batch_fast(texts, add_special_tokens=False)]

    def learn(self, new: list[bytes]) -> None:
        rest = []
        for w in new:
            text = w.decode()
            if _SIMPLE.fullmatch(text) and not any(t in text for t in self.added):
                self.words[w] = b"".join(map(self.piece, _PIECES.findall(text.lower())))
            else:
                rest.append((w, text))
        for at in range(0, len(rest), 20_000):
            part = rest[at : at + 20_000]
            self.words.update(zip([w for w, _ in part], self.whole([t for _, t in part]), strict=True))

    def of_texts(self, texts: list[str | None]) -> list[bytes]:
        if not self.by_word:
            return self.whole([t or "" for t in texts])
        split = [(t or "").encode().split() for t in texts]
        known = self.words
        every = set().union(*split) if split else set()
        new = [w for w in every if w not in known]
        if len(known) + len(new) > REMEMBERED:
            known.clear()
            new = list(every)
        self.learn(new)
        return [b"".join(map(known.__getitem__, ws)) for ws in split]


def coder_of(path: str) -> WordIds:
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    if path not in _workers:
        _workers[path] = WordIds(path)
    return _workers[path]


def token_ids(texts: list[str | None], path: str) -> list[list[int]]:
    """Ids of each text, as the tokenizer gives them without special tokens of its own."""
    coder = coder_of(path)
    return [np.frombuffer(x, coder.kind).tolist() for x in coder.of_texts(texts)]


def _coder(path: str | None):
    def code(batches):
        from multimine import _tokenizer_assets

        coder = coder_of(path or _tokenizer_assets.path(TOKENIZER))
        tail = coder.pack([END_ID])
        for batch in batches:
            texts = batch.column(1)
            for row, end, _, _ in K.blocks(texts, 1 << 21):
                ids = coder.of_texts(texts.slice(row, end - row).to_pylist())
                places = curve_place([np.frombuffer(x, coder.kind) for x in ids])
                size = end - row
                yield pa.RecordBatch.from_arrays([pa.array(places, pa.int64()), batch.column(0).slice(row, size), pa.array([np.dtype(coder.kind).itemsize] * size, pa.int8()), pa.array([x + tail for x in ids], pa.binary())],
                                                 names=["place", "doc_id", "width", "ids"])

    return code


class Packer:
    """Cuts documents, in order, into sequences of ``size`` tokens; the rest is cut at powers of two."""

    def __init__(self, size: int, first_sequence: int):
        self.size, self.sequence, self.open, self.filled = size, first_sequence, [], 0

    def add(self, doc_id, ids: np.ndarray) -> Iterator[tuple]:
        at, n = 0, len(ids)
        while at < n:
            take = min(self.size - self.filled, n - at)
            self.open.append((doc_id, at, ids[at : at + take], n))
            self.filled += take
            at += take
            if self.filled == self.size:
                yield from self._emit(self.open)
                self.open, self.filled = [], 0

    def _emit(self, pieces: list[tuple]) -> Iterator[tuple]:
        offset = 0
        for doc_id, start, ids, n in pieces:
            yield doc_id, start, len(ids), zlib.crc32(ids.astype("<u4").tobytes()), n, self.sequence, offset, ids
            offset += len(ids)
        self.sequence += 1

    def finish(self) -> Iterator[tuple]:
        while self.filled:
            room, pieces = 1 << (self.filled.bit_length() - 1), []
            self.filled -= room
            while room:
                doc_id, start, ids, n = self.open.pop(0)
                pieces.append((doc_id, start, ids[:room], n))
                if len(ids) > room:
                    self.open.insert(0, (doc_id, start + room, ids[room:], n))
                room -= len(pieces[-1][2])
            yield from self._emit(pieces)


_PIECE = [("doc_id", pa.int64()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64()), ("doc_tokens", pa.int64()), ("sequence_id", pa.int64()), ("offset", pa.int64())]
_PIECE_SQL = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


def _cutter(size: int, with_ids: bool):
    def table(rows):
        columns = list(zip(*rows, strict=True))
        out = [pa.array(list(c), k) for c, (_, k) in zip(columns, _PIECE, strict=False)]
        if with_ids:
            out.append(pa.array([x.astype(np.int32) for x in columns[-1]], pa.list_(pa.int32())))
        return pa.RecordBatch.from_arrays(out, names=[n for n, _ in _PIECE] + ["ids"] * with_ids)

    def cut(batches):
        packer = Packer(size, TaskContext.get().partitionId() << 36)
        held = []
        for batch in batches:
            for doc_id, width, ids in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
                held.extend(packer.add(doc_id, np.frombuffer(ids.as_buffer(), f"<u{width}")))
                if len(held) >= 2000:
                    yield table(held)
                    held = []
        held.extend(packer.finish())
        if held:
            yield table(held)

    return cut


def pack(docs: DataFrame, size: int = SEQUENCE_TOKENS, tokenizer: str | None = None, with_ids: bool = False) -> DataFrame:
    """One row per piece of a document: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset (and ids, on demand).

    Every row of ``docs`` (doc_id, text; other columns are ignored) gives the
    ids of its text and an end id; a null text is empty.  Equal places are
    ordered by doc_id.  An empty table gives no rows.  tokenizer: the path of a
    tokenizer file that executors can read.
    """
    scratch = Scratch(docs.sparkSession, "packing")
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    coded = scratch.save(texts.mapInArrow(_coder(tokenizer), "place long, doc_id long, width byte, ids binary"), "coded")
    held = coded.select(F.sum(F.octet_length("ids")).alias("b")).first()["b"] or 0
    ranges = max(1, math.ceil(held / RANGE_BYTES))
    sorted_rows = coded.repartitionByRange(ranges, "place", "doc_id").sortWithinPartitions("place", "doc_id").select("doc_id", "width", "ids")
    return sorted_rows.mapInArrow(_cutter(size, with_ids), _PIECE_SQL + ", ids array<int>" * with_ids)
