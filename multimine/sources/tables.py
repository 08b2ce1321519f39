"""Readers and writers of tables, baskets and answers."""

from __future__ import annotations

import json
from decimal import Decimal

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.grid import Conjunct
from ..plans.planner import MineFrequent, MineWithin

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def table(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{name}.parquet")


def read_tables(spark: SparkSession, folder: str) -> dict[str, DataFrame]:
    return {name: table(spark, folder, name) for name in TABLES}


def read_baskets_text(spark: SparkSession, path: str, separator: str = r"\s+", dataset: str = "A") -> DataFrame:
    """One transaction per line, as (dataset, tid, item) rows; blank lines have none."""
    lines = spark.read.text(path).select(F.monotonically_increasing_id().alias("tid"), F.split(F.trim("value"), separator).alias("items"))
    rows = lines.select(F.lit(dataset).alias("dataset"), "tid", F.explode(F.array_distinct("items")).alias("item"))
    return rows.where("item <> ''")


def read_long(spark: SparkSession, path: str, fmt: str, tid: str = "tid", item: str = "item", dataset: str | None = None, **options) -> DataFrame:
    """(tid, item) rows of a file, as (dataset, tid, item); ``dataset``: the column that names it."""
    rows = spark.read.format(fmt).options(**options).load(path)
    return rows.select((F.col(dataset) if dataset else F.lit("A")).cast("string").alias("dataset"), F.col(tid).cast("long").alias("tid"), F.col(item).cast("string").alias("item")).where("item is not null")


def stream_events(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """A replay of the events table as a stream."""
    schema = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def write_answer(df: DataFrame, path: str, fmt: str = "parquet") -> None:
    df.write.mode("overwrite").format(fmt).save(path)


def write_plan(spark: SparkSession, steps: list, path: str) -> None:
    """A plan's steps as JSON lines, in order."""
    rows = [(i, json.dumps({"kind": type(s).__name__, "dataset": s.dataset, "alpha": str(s.alpha), "within": [{d: str(t) for d, t in c.cells} for c in getattr(s, "within", ())], "max_len": s.max_len})) for i, s in enumerate(steps)]
    spark.createDataFrame(rows, "seq int, step string").coalesce(1).sortWithinPartitions("seq").write.mode("overwrite").json(path)


def read_plan(spark: SparkSession, path: str) -> list:
    """The steps that ``write_plan`` wrote."""
    out = []
    for r in spark.read.schema("seq int, step string").json(path).orderBy("seq").collect():
        x = json.loads(r.step)
        alpha = Decimal(x["alpha"])
        if x["kind"] == "MineFrequent":
            out.append(MineFrequent(x["dataset"], alpha, x["max_len"]))
        else:
            out.append(MineWithin(x["dataset"], alpha, tuple(Conjunct.of(c) for c in x["within"]), x["max_len"]))
    return out


def write_store(rows: DataFrame, path: str) -> None:
    """Pattern counts laid out for reading by dataset, length and smallest count."""
    rows.repartition("dataset", "len").sortWithinPartitions("dataset", "len", F.desc("cnt")).write.mode("overwrite").partitionBy("dataset", "len").parquet(path)
