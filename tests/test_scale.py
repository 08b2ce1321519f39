"""Bounds that hold before work is done, caches that are opened again, and what planning can be told."""

from collections import Counter
from decimal import Decimal
from itertools import combinations

import numpy as np
import pytest
from pyspark.sql import functions as F

from multimine import workload
from multimine.cache import PatternCache
from multimine.engine import CachePolicy, MiningSession
from multimine.operators import mining
from multimine.operators.algebra import patterns_of
from multimine.operators.encode import Collection
from multimine.plans.frontend import MiningQuery
from multimine.plans.planner import MineFrequent, plan_two_phase
from multimine.plans.predicate import support
from multimine.plans.share import order_greedily, saved_support
from multimine.sources.tables import read_plan, write_plan
from multimine.workload import query

A, B = support("A"), support("B")


@pytest.fixture(scope="module")
def collection(spark):
    rng = np.random.default_rng(3)
    rows = [(d, t, "abcdefgh"[i]) for d in "ABCD" for t in range(40) for i in rng.choice(8, rng.integers(2, 7), replace=False)]
    return Collection(spark.createDataFrame(rows + rows[:9], "dataset string, tid long, item string"))


def rows_of(df):
    return {tuple(r.itemset): r.cnt for r in df.collect()}


def test_the_fan_out_is_known_before_candidates_are_made():
    rng = np.random.default_rng(1)
    for k in (1, 2, 3):
        sets = np.array(sorted({tuple(sorted(rng.choice(12, k, replace=False).tolist())) for _ in range(60)}), np.int32)
        made = sum(a[:-1] == b[:-1] for a, b in combinations(map(tuple, sets.tolist()), 2))
        assert mining.fan_out(sets) == made >= len(mining.next_candidates(sets))
    assert not mining._fits(np.arange(50_000, dtype=np.int32)[:, None]) and mining._fits(np.arange(500, dtype=np.int32)[:, None])


@pytest.mark.parametrize("engine", ["levelwise", "two_scan", "bitmap"])
def test_engines_join_beyond_the_bound(monkeypatch, collection, engine):
    want = rows_of(mining.mine_frequent(collection["A"], Decimal("0.2"), 3))
    monkeypatch.setattr(mining, "MAX_BROADCAST_BYTES", 64)
    assert rows_of(mining.mine_frequent(collection["A"], Decimal("0.2"), 3, engine)) == want


def test_restricted_mining_joins_beyond_the_bound(monkeypatch, collection):
    within = mining.mine_frequent(collection["B"], Decimal("0.3"))
    want = rows_of(mining.mine_within(collection["A"], Decimal("0.2"), within))
    monkeypatch.setattr(mining, "MAX_BROADCAST_BYTES", 64)
    assert rows_of(mining.mine_within(collection["A"], Decimal("0.2"), within)) == want


def test_a_cache_is_opened_again(spark, collection, tmp_path):
    session = MiningSession(collection, CachePolicy(keep_results=True))
    q = query("t2", ("0.3", "0.3", "0.2", "0.2"))
    want = sorted(map(tuple, session.answer(q).collect()))
    session.base.save(str(tmp_path / "cache"))
    again = MiningSession(collection, CachePolicy(keep_results=True))
    again.base = PatternCache.load(spark, str(tmp_path / "cache"))
    run = again.run_batch([q])
    assert run.operators == 0 and sorted(map(tuple, again.decoded(run.answers[0], again.parse(q)).collect())) == want
    assert again.base.answerable(q.grid()) == list(range(len(q.grid().columns)))
    stale = PatternCache.load(spark, str(tmp_path / "cache"), versions={"A": 3})
    assert "A" not in stale.counts and all(c.get("A") is None for c in stale.summary.columns) and stale.answerable(q.grid()) == [j for j, c in enumerate(q.grid().columns) if c.get("A") is None]


def test_files_are_evicted_too(spark, collection):
    cache = PatternCache(spark, collection.sizes, memory_rows=1)
    cache.record(MineFrequent("A", Decimal("0.1"), 2), mining.mine_frequent(collection["A"], Decimal("0.1"), 2))
    assert cache.stored("A") > 9
    cache.evict(9)
    assert 0 < cache.stored("A") <= 9
    least = min(r.cnt for r in cache.rows(["A"]).collect())
    assert cache.rows(["A"]).where(F.col("cnt") >= least).count() == cache.stored("A")
    in_memory = PatternCache(spark, collection.sizes)
    grid = query("t1", ("0.3", "0.3", "0.1", "0.1")).grid()
    for d in "AB":
        found = mining.mine_frequent(collection[d], Decimal("0.2"))
        for c in (cache, in_memory):
            c.invalidate(d)
            c.record(MineFrequent(d, Decimal("0.2")), found)
    read = lambda c: sorted((tuple(r.itemset), r.cnt_A, r.cnt_B) for r in c.needed(grid, "AB").collect())
    assert read(cache) == read(in_memory) != []


def test_rejected_sets_are_not_counted_again(spark, collection):
    def counted(cache):
        mining.COUNTERS.reset()
        session = MiningSession(collection, CachePolicy(keep_results=True))
        session.base = cache
        out = [rows_of(session.run_batch([MiningQuery.of(A >= t, "A")]).answers[0].withColumnRenamed("cnt_A", "cnt")) for t in ("0.4", "0.3")]
        return out, mining.COUNTERS.candidates

    plain, most = counted(PatternCache(spark, collection.sizes, single_row_only=True))
    kept, fewer = counted(PatternCache(spark, collection.sizes, single_row_only=True, keep_negative=True))
    assert plain == kept and fewer < most
    cache = PatternCache(spark, collection.sizes, single_row_only=True)
    engine = MiningSession(collection).engine
    engine.execute(plan_two_phase(query("t1", ("0.3", "0.3", "0.1", "0.1")).grid()), cache)
    assert all(len(c.cells) == 1 for c in cache.summary.columns)


def test_plans_by_item_counts(collection):
    session = MiningSession(collection)
    plain = session.answer(query("t3", ("0.3", "0.4", "0.2", "0.2")))
    cost = session.calibrated()
    items = sum(c >= 0.5 * collection.sizes["A"] for c in mining.item_counts(collection["A"]).values())
    assert cost([("A", Decimal("0.5"))]) == items**2 + 1
    assert sorted(map(tuple, session.answer(query("t3", ("0.3", "0.4", "0.2", "0.2"))).collect())) == sorted(map(tuple, plain.collect()))


def test_plans_are_written_and_read(spark, tmp_path):
    steps = plan_two_phase(query("t4", ("0.3", "0.2", "0.1", "0.1"), 3).grid())
    write_plan(spark, steps, str(tmp_path / "plan"))
    again = read_plan(spark, str(tmp_path / "plan"))
    assert list(map(str, again)) == list(map(str, steps)) and [s.max_len for s in again] == [s.max_len for s in steps]


def test_the_sixth_template_has_thresholds_of_its_own():
    grid = MiningQuery.of(workload.t6_own(("0.9", "0.8", "0.7", "0.6", "0.85", "0.65"), ("0.1", "0.2", "0.3", "0.4", "0.15", "0.25")), "ABCD").grid()
    assert len(grid.columns) == 12 and {str(c) for c in grid.columns if len(c.cells) == 1} == {"A@.9", "B@.7", "C@.85"}
    drawn = [q for q in workload.random_queries("sparse", 40) if len(q.grid().columns) == 12]
    assert drawn and all(len({t for c in q.grid().columns for _, t in c.cells}) > 4 for q in drawn)


def test_measures():
    assert workload.setting_gain({"LQ": [4.0, 9.0], "GQ": [2.0, 2.0]}, {"LQ": [2.0, 3.0], "GQ": [2.0, 1.0]}) == (2.5 + 1.5) / 2
    steps = [MineFrequent("A", Decimal("0.5")), MineFrequent("B", Decimal("0.25"))]
    assert saved_support(steps) == 6
    plans = [[MineFrequent("A", Decimal("0.1"))], [MineFrequent("A", Decimal("0.2"))], [MineFrequent("A", Decimal("0.05"))]]
    by_support = order_greedily(plans, saved_support)
    assert by_support.saved == 2 and by_support.kept[0] == (MineFrequent("A", Decimal("0.05")),)


def test_the_optimiser_shares_equal_subplans_only(collection):
    """The control: relational reuse finds an equal step, not one that another contains."""
    level = lambda t: collection.baskets.where((F.col("dataset") == "A") & (F.size("items") >= t)).select(F.explode("items").alias("i")).groupBy("i").agg(F.count("*").alias("cnt"))
    join = lambda x, y: x.withColumnRenamed("cnt", "one").hint("merge").join(y, "i")
    spark = collection.spark
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        assert workload.reused_subplans(join(level(3), level(3))) == 1 and workload.reused_subplans(join(level(3), level(4))) == 0
    finally:
        spark.conf.unset("spark.sql.adaptive.enabled")
    found = mining.mine_frequent(collection["A"], Decimal("0.2"))
    assert patterns_of(found).columns == ["itemset"] and patterns_of(found).count() == found.count()


def test_sequences(spark):
    texts = {"A": ["xyx", "xy", "yx", "xxz", "zyx"], "B": ["xy", "zz", "yxy"]}
    rows = [(d, i, x, at) for d, ts in texts.items() for i, t in enumerate(ts) for at, x in enumerate(t)]
    c = Collection(spark.createDataFrame(rows, "dataset string, tid long, item string, at int"), order="at")

    def holds(t, s):
        it = iter(t)
        return all(x in it for x in s)

    every = {"".join(t[i] for i in pick) for ts in texts.values() for t in ts for k in range(1, 4) for pick in combinations(range(len(t)), k)}
    count = lambda d, s: sum(holds(t, s) for t in texts[d])
    got = {r.itemset.replace("|", ""): (r.cnt_A, r.cnt_B) for r in MiningSession(c).answer(MiningQuery.of((A >= "0.4") & (B < "0.6"), "AB"), fill="complete").collect()}
    assert got == {s: (count("A", s), count("B", s)) for s in every if count("A", s) >= 2 and count("B", s) < 1.8} and "yx" in got


def test_transactions_gathered_as_masks_are_those_gathered_as_sets(spark, monkeypatch):
    from multimine.operators import encode

    rng = np.random.default_rng(8)
    rows = [(d, t % 25 if d == "A" else t, f"i{i}") for d in "AB" for t in range(50) for i in rng.choice(130, 9, replace=False)]
    rows += [("A", 1, None), ("C", 2, "i63"), ("C", 2, "i63"), ("C", 3, "i63"), ("C", 4, ""), ("D", 5, None)]
    frame = spark.createDataFrame(rows, "dataset string, tid long, item string")
    masked = Collection(frame)
    monkeypatch.setattr(encode, "MAX_MASK_ITEMS", 0)
    sets = Collection(frame)
    assert sets["A"].equal is None and masked["A"].equal is not None
    assert masked.items == sets.items and masked.sizes == sets.sizes == {"A": 25, "B": 50, "C": 3}
    assert masked.dictionary.sort("id").collect() == sets.dictionary.sort("id").collect()
    for d in "ABC":
        own = {r.tid: r["items"] for r in masked[d].baskets.collect()}
        assert own == {r.tid: r["items"] for r in sets[d].baskets.collect()}
        assert {tuple(r["items"]): r.n for r in masked[d].equal.collect()} == Counter(map(tuple, own.values()))
        for least in (2, 3):
            for (x, n), (y, m) in zip(mining.singles_and_pairs(masked[d], least), mining.singles_and_pairs(sets[d], least), strict=False):
                assert dict(zip(map(tuple, x.tolist()), n.tolist(), strict=True)) == dict(zip(map(tuple, y.tolist()), m.tolist(), strict=True))
        for engine in ("vertical", "grow"):
            assert rows_of(mining.mine_frequent(masked[d], Decimal("0.1"), engine=engine)) == rows_of(mining.mine_frequent(sets[d], Decimal("0.1")))


def test_a_query_on_one_dataset_gathers_no_other(spark):
    from multimine.queries import mining as queries
    from multimine.sources.datasets import basket_perturbed

    folder = "/root/testdata/sf0.001"
    queries.QUERIES["sf_whole_vertical"](spark, folder).collect()
    assert list(queries.collection(spark, folder, "basket_perturbed", "A").refs) == ["A"]
    every = Counter(basket_perturbed(spark, folder).collect())
    for names in ("A", "D", "BC", "CD"):
        assert Counter(basket_perturbed(spark, folder, names).collect()) == Counter({r: n for r, n in every.items() if r.dataset in names})
