"""Where the corpus operators keep intermediate tables, and how they deal out texts."""

from __future__ import annotations

import atexit
import re
import shutil
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import kernels as K

#: Text bytes that one batch of documents holds, about; a longer document is a batch of its own.
BATCH_BYTES = 8 << 20


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share, by spark.checkpoint.dir.

    Where that is unset, a session on this machine alone gets a folder of its
    own, deleted when it ends; a cluster is refused.
    """
    at = spark.conf.get("spark.checkpoint.dir", None)
    if not at:
        if not re.match(r"local($|\[)", spark.sparkContext.master):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        at = getattr(shared_dir, "own", None)
        if at is None:
            at = shared_dir.own = tempfile.mkdtemp(prefix="multimine-")
            atexit.register(shutil.rmtree, at, True)
    return at.rstrip("/")


#: Spark's setting, of the session, by which the shuffle files of a finished query are deleted.
_CLEAN_UP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


class Scratch:
    """Written tables of one operator call; each cuts the lineage, so a lost executor costs one step at most."""

    def __init__(self, spark: SparkSession, what: str):
        self.spark = spark
        self.path = f"{shared_dir(spark)}/{what}-{uuid.uuid4().hex}"
        self.saved: list[str] = []

    def save(self, df: DataFrame, name: str) -> DataFrame:
        """``df``, written and read again.  Nothing needs its shuffle files then, so Spark deletes them as the write ends."""
        at = f"{self.path}/{name}"
        before = self.spark.conf.get(_CLEAN_UP, None)
        self.spark.conf.set(_CLEAN_UP, "true")
        try:
            df.write.mode("overwrite").parquet(at)
        finally:
            self.spark.conf.unset(_CLEAN_UP) if before is None else self.spark.conf.set(_CLEAN_UP, before)
        self.saved.append(name)
        return self.spark.read.schema(df.schema).parquet(at)

    def keep_only(self, *names: str) -> None:
        """Delete the saved tables but these."""
        for name in [x for x in self.saved if x not in names]:
            self.drop(name)

    def drop(self, name: str) -> None:
        """Delete a saved table that nothing will read again."""
        at = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.path}/{name}")
        at.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(at, True)
        self.saved.remove(name)


def text_bytes(docs: DataFrame, column: str = "text") -> int:
    """Bytes of all texts: a native sum over one column, to size partitions by."""
    return int(docs.select(F.sum(F.octet_length(column)).alias("b")).first()["b"] or 0)


def hash_sample(rows: DataFrame, least_first: list, size: int, total: int, keep=None) -> DataFrame:
    """At most ``size`` rows, those of smallest hash of doc_id; ``total``: how many there are to choose from.

    A bound on the hash leaves about four times as many as asked for, before
    ``keep`` is tested and before anything is sorted, so what meets in one task
    doesn't grow with the input.
    """
    if total > 4 * size:
        rows = rows.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)) < max(1, (4 * size << 30) // total))
    if keep is not None:
        rows = rows.where(keep)
    return rows.orderBy(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)), "doc_id", *least_first).limit(size)


def pack_ints(x: np.ndarray) -> bytes:
    """Integers by byte planes, compressed: high bytes that are mostly zero take next to no room."""
    x = np.ascontiguousarray(x)
    return zstandard.compress(np.ascontiguousarray(x.view(np.uint8).reshape(-1, x.itemsize).T), 3)


def unpack_ints(b: bytes, kind) -> np.ndarray:
    planes = np.frombuffer(zstandard.decompress(b), np.uint8).reshape(np.dtype(kind).itemsize, -1)
    return np.ascontiguousarray(planes.T).view(kind).ravel()


def pack_sorted(x: np.ndarray) -> bytes:
    """Sorted unsigned integers by their differences."""
    return pack_ints(np.diff(x.astype(np.uint64), prepend=np.uint64(0)))


def unpack_sorted(b: bytes) -> np.ndarray:
    return np.cumsum(unpack_ints(b, np.uint64), dtype=np.uint64)


def pack_table(table: pa.Table) -> bytes:
    sink = pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, table.schema) as out:
        out.write_table(table)
    return zstandard.compress(sink.getvalue(), 6)


def unpack_table(packed: bytes) -> pa.Table:
    return pa.ipc.open_stream(zstandard.decompress(packed)).read_all().combine_chunks()


def deal(batches: Iterator[pa.RecordBatch], limit: int) -> Iterator[tuple[int, pa.Table]]:
    """(batch, table) of runs of a task's rows of about ``limit`` bytes of text; batch ids differ between tasks."""
    held, size, number = [], 0, TaskContext.get().partitionId() << 32
    for b in batches:
        for row, end, data, _ in K.blocks(b.column(b.schema.get_field_index("text")), limit):
            if held and size + len(data) > limit:
                yield number, pa.Table.from_batches(held).combine_chunks()
                held, size, number = [], 0, number + 1
            held.append(b.slice(row, end - row))
            size += len(data)
    if held:
        yield number, pa.Table.from_batches(held).combine_chunks()


class Batches:
    """Documents packed into batches where they lie: a row (batch, size, packed) is a compressed table of some megabytes.

    What later passes tell a batch is shuffled to it, and the packed texts are
    a third of the raw ones.  ``bytes``: of all texts.
    """

    def __init__(self, scratch: Scratch, docs: DataFrame, batch_bytes: int = BATCH_BYTES):
        def pack(batches):
            for number, table in deal(batches, batch_bytes):
                size = int(K.text_buffer(table["text"])[1][-1])
                yield pa.RecordBatch.from_arrays([pa.array([number], pa.int64()), pa.array([size], pa.int64()), pa.array([pack_table(table)], pa.binary())], names=["batch", "size", "packed"])

        self.table = scratch.save(docs.mapInArrow(pack, "batch long, size long, packed binary"), "batches")
        self.bytes = int(self.table.agg(F.sum("size").alias("b")).first()["b"] or 0)


def shard_of(hashes: np.ndarray, shards: int) -> np.ndarray:
    """The shard of each scattered 64-bit number; it grows with the number."""
    return ((hashes >> np.uint64(32)) * np.uint64(shards) >> np.uint64(32)).astype(np.int64)
