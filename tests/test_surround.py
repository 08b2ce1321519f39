"""Readers, streams, and the entry module against SQL on the smallest tables."""

import os

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from multimine.sources.tables import read_baskets_text, read_long, stream_events, table, write_answer, write_store
from multimine.streaming import events as streams

FOLDER = "/root/testdata/sf0.001"
SAMPLE = ["mq_t1", "mq_t2", "mq_t4", "batch_lq", "batch_setting_iv", "algebra_union", "answer_complete", "plan_pair_merged", "precolor_table8", "published_speedups", "join_interval", "cube_counts", "rules", "closed", "events_session", "fn_map", "udtf_subsets"]


@pytest.fixture(scope="module")
def sql():
    c = duckdb.connect()
    for f in os.listdir(FOLDER):
        c.execute(f"CREATE VIEW {f.removesuffix('.parquet')} AS SELECT * FROM '{FOLDER}/{f}'")
    return c


@pytest.mark.parametrize("name", SAMPLE)
def test_queries_equal_their_sql(spark, sql, name):
    ours = entry.queries()[name](spark, FOLDER)
    names = sorted(ours.columns)
    rows = sorted(map(repr, (tuple(r) for r in ours.select(*names).collect())))
    got = sql.execute(f"SELECT {', '.join(names)} FROM ({entry.oracle_sql()[name]})").fetchall()
    assert rows == sorted(map(repr, got)) and rows


def test_each_oracle_has_a_query():
    assert entry.oracle_sql().keys() <= entry.queries().keys()


def test_flagship(spark):
    assert entry.entry(spark).count() > 0


def test_readers_and_writers(spark, tmp_path):
    (tmp_path / "b.txt").write_text("a b b\n\nc a\n")
    assert read_baskets_text(spark, str(tmp_path / "b.txt")).groupBy("item").count().collect().__len__() == 3
    rows = spark.createDataFrame([(1, "x"), (1, "y"), (2, None)], "tid long, item string")
    for fmt in ("csv", "json", "orc", "parquet"):
        write_answer(rows, str(tmp_path / fmt), fmt)
        got = read_long(spark, str(tmp_path / fmt), fmt) if fmt != "csv" else read_long(spark, str(tmp_path / fmt), fmt, tid="_c0", item="_c1")
        assert got.count() == 2
    store = spark.createDataFrame([("A", 1, [1], 5), ("A", 2, [1, 2], 3)], "dataset string, len int, itemset array<int>, cnt long")
    write_store(store, str(tmp_path / "store"))
    assert spark.read.parquet(str(tmp_path / "store")).where("dataset = 'A' and len = 2").count() == 1


def test_stream_equals_batch(spark, tmp_path):
    events = table(spark, FOLDER, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    source = str(tmp_path / "events")
    events.repartition(1).write.parquet(source)
    q = streams.tumbling(streams.deduplicated(stream_events(spark, source)), late=None).writeStream.format("memory").queryName("weeks").outputMode("append").option("checkpointLocation", str(tmp_path / "c1")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    key = lambda df: sorted((r.start, r.event_type, r.cnt) for r in df.collect())
    # windows that the watermark has passed are out, and equal the batch's
    done = key(spark.table("weeks"))
    assert done and set(done) <= set(key(streams.tumbling(events)))
    q = streams.tumbling(stream_events(spark, source)).writeStream.format("memory").queryName("all_weeks").outputMode("complete").option("checkpointLocation", str(tmp_path / "c3")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert key(spark.table("all_weeks")) == key(streams.tumbling(events))
    count = lambda batch: batch.groupBy("event_type").agg(F.count("*").alias("cnt"))
    store, want = str(tmp_path / "store"), {r.event_type: r.cnt for r in count(events).collect()}
    held = lambda: {r.event_type: r.cnt for r in streams.refreshed(spark, store, ["event_type"]).collect()}
    streams.refresh(stream_events(spark, source), count, store, str(tmp_path / "c2")).awaitTermination(120)
    assert held() == want
    # a restart that has lost its last commit hands the batch over again
    for f in (tmp_path / "c2" / "commits").iterdir():
        f.unlink()
    streams.refresh(stream_events(spark, source), count, store, str(tmp_path / "c2")).awaitTermination(120)
    assert held() == want


PLANS = ["plan_running", "plan_frequent_only", "plan_pair_separate", "plan_pair_local", "plan_pair_local_modified", "plan_pair_warm", "plan_pair_warm_local", "merge_table3", "order_exhaustive", "containment_table2", "plan_template_sizes"]


@pytest.mark.parametrize("name", PLANS)
def test_plans_are_carried_out_on_a_table(spark, sql, name):
    """The figures come from the events, and equal the SQL."""
    test_queries_equal_their_sql(spark, sql, name)
    assert {"n_patterns", "n_cells"} & set(entry.queries()[name](spark, FOLDER).columns) and "events" in entry.oracle_sql()[name]
