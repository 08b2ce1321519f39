"""Engines, cache and sessions on hand-made and given data, against brute force."""

import random
from collections import Counter
from decimal import Decimal
from itertools import combinations

import pytest
from pyspark.sql import functions as F

from multimine.cache import PatternCache
from multimine.engine import CachePolicy, MiningSession
from multimine.operators import mining
from multimine.operators.algebra import is_down_closed, named, pattern_union
from multimine.operators.encode import Collection, build_dictionary
from multimine.plans.frontend import MiningQuery
from multimine.plans.grid import Conjunct
from multimine.plans.planner import MineFrequent
from multimine.plans.predicate import NotAdmissible, holds, support
from multimine.workload import query

A, B, C, D = (support(x) for x in "ABCD")


@pytest.fixture(scope="module")
def baskets():
    rng = random.Random(7)
    return {d: [frozenset(rng.sample("abcdefg", rng.randint(1, 5))) for _ in range(n)] for d, n in (("A", 40), ("B", 30), ("C", 20), ("D", 10))}


@pytest.fixture(scope="module")
def collection(spark, baskets):
    rows = [(d, i, x) for d, bs in baskets.items() for i, b in enumerate(bs) for x in b]
    rows += rows[:5]  # repeated items count once
    return Collection(spark.createDataFrame(rows, "dataset string, tid long, item string"))


def counts(baskets, d):
    out = {}
    for b in baskets[d]:
        for k in range(1, len(b) + 1):
            for s in combinations(sorted(b), k):
                out[s] = out.get(s, 0) + 1
    return out


def read(collection, df):
    return {tuple(sorted(collection.items[i] for i in r.itemset)): r.cnt for r in df.collect()}


@pytest.mark.parametrize("engine", mining.ENGINES)
@pytest.mark.parametrize("alpha,max_len", [("0.1", None), ("0.25", 2)])
def test_engines_agree_with_brute_force(collection, baskets, engine, alpha, max_len):
    found = read(collection, mining.mine_frequent(collection["A"], Decimal(alpha), max_len, engine))
    least = float(alpha) * len(baskets["A"])
    assert found == {s: c for s, c in counts(baskets, "A").items() if c >= least and (max_len is None or len(s) <= max_len)}


@pytest.mark.parametrize("engine", ["count", "levelwise", "filter_after"])
def test_restricted_mining(collection, baskets, engine):
    known = mining.mine_frequent(collection["A"], Decimal("0.2"))
    found = read(collection, mining.mine_within(collection["B"], Decimal("0.1"), known, None, engine))
    a, b = counts(baskets, "A"), counts(baskets, "B")
    assert found == {s: c for s, c in b.items() if c >= 3 and a.get(s, 0) >= 8}
    assert is_down_closed(known) and not is_down_closed(known.where(F.size("itemset") > 1))


def test_supports_are_checked(collection):
    for bad in ("0", "1.5"):
        with pytest.raises(ValueError):
            mining.mine_frequent(collection["A"], Decimal(bad))


@pytest.mark.parametrize("method", ["SQ", "LQ", "GQ", "FQ"])
@pytest.mark.parametrize("setting", ["I", "II", "III", "IV"])
def test_every_method_and_setting_gives_the_same_answers(collection, baskets, method, setting):
    session = MiningSession(collection, CachePolicy.setting(setting, dict.fromkeys("ABCD", Decimal("0.3"))))
    every = {d: counts(baskets, d) for d in "ABCD"}
    batch = [query("t2", ("0.2", "0.3", "0.15", "0.1"), None), query("t4", ("0.2", "0.2", "0.3", "0.3"), None), query("t6", ("0.3", "0.3", "0.2", "0.2"), None), query("t1", ("0.1", "0.2", "0.1", "0.1"), None)]
    for part in (batch[:2], batch[2:]):
        for q, answer in zip(part, session.run_batch(part, method).answers, strict=True):
            sets = {tuple(sorted(collection.items[i] for i in r.itemset)) for r in answer.collect()}
            assert sets == {s for s in set().union(*every.values()) if holds(q.condition, {d: every[d].get(s, 0) for d in "ABCD"}, collection.sizes)}


def test_the_cache_holds_what_it_says(collection, baskets):
    session = MiningSession(collection, CachePolicy(keep_results=True))
    session.run_batch([query("t2", ("0.2", "0.3", "0.15", "0.1"), None)], "GQ")
    cache = session.base
    cache.remove("A", Decimal("0.25"))
    every = {d: counts(baskets, d) for d in "ABCD"}
    stored = {d: {tuple(sorted(collection.items[i] for i in s)): c for s, c in x.items()} for d, x in cache.counts.items()}
    for column in cache.summary.columns:
        for s in set().union(*every.values()):
            if all(every[d].get(s, 0) >= t * collection.sizes[d] for d, t in column.cells):
                assert all(stored[d][s] == every[d][s] for d, _ in column.cells)


def test_cache_primitives(spark, collection):
    cache = PatternCache(spark, collection.sizes)
    step = MineFrequent("A", Decimal("0.2"))
    found = mining.mine_frequent(collection["A"], step.alpha)
    with pytest.raises(LookupError):
        cache.get("A", Decimal("0.3"))
    cache.record(step, found)
    assert cache.get("A", Decimal("0.3")).count() == found.where("cnt >= 12").count()
    with pytest.raises(ValueError):
        cache.add("A", found.withColumn("cnt", F.col("cnt") + 1))
    spilled = PatternCache(spark, collection.sizes, memory_rows=1, path=cache.path)
    spilled.record(step, found)
    assert spilled.rows(["A"]).count() == found.count()
    assert sorted(map(tuple, (r.itemset for r in spilled.matching((Conjunct.of({"A": "0.3"}),)).collect()))) == cache.matching((Conjunct.of({"A": "0.3"}),))
    cache.evict(5)
    assert sum(map(len, cache.counts.values())) <= 5
    cache.invalidate("A")
    assert not cache.summary.columns and cache.rows(["A"]).count() == 0


def test_strict_and_complete_and_enumerated(collection, baskets):
    session = MiningSession(collection, max_len=2)
    every = {d: {s: c for s, c in counts(baskets, d).items() if len(s) <= 2} for d in "ABCD"}
    q = MiningQuery.of((A > "0.2") & (B <= "0.3"), "AB", 2)
    got = {r.itemset: (r.cnt_A, r.cnt_B) for r in session.answer(q, fill="complete").collect()}
    assert got == {"|".join(s): (c, every["B"].get(s, 0)) for s, c in every["A"].items() if c > 8 and every["B"].get(s, 0) <= 9}
    wild = MiningQuery.of(A < "0.1", "A", 2)
    with pytest.raises(NotAdmissible):
        session.answer(wild)
    assert {r.itemset for r in session.answer(wild, allow_enumeration=True).collect()} == {"|".join(s) for s, c in every["A"].items() if c < 4}


def test_queue_and_empty_dataset(spark):
    rows = spark.createDataFrame([("A", 1, "x"), ("A", 2, "x"), ("A", 2, "y")], "dataset string, tid long, item string")
    c = Collection(rows, ["A", "B"])
    session = MiningSession(c)
    session.submit("SELECT F.I, F.A, F.B FROM Frequency(I, A, B) F WHERE F.A >= 0.5 AND F.B < 0.5")
    session.submit(MiningQuery.of((A >= "0.5") & (B >= "0.5"), "AB"))
    run = session.run(5)
    assert [a.count() for a in run.answers] == [3, 0] and len(session.queue) == 0


def test_large_dictionaries_are_ranked_by_ranges(spark):
    rows = spark.createDataFrame([("A", i, f"x{j}") for i in range(60) for j in range(i + 1)], "dataset string, tid long, item string")
    read = lambda d: sorted((r.id, r.item, r.total_cnt) for r in d.collect())
    assert read(build_dictionary(rows, max_window=5)) == read(build_dictionary(rows))


def test_union_of_pattern_tables(collection):
    a, b = (named(mining.mine_frequent(collection[d], Decimal("0.3")), d) for d in "AB")
    both = pattern_union(a, b)
    assert both.columns == ["itemset", "cnt_A", "cnt_B"] and both.count() == a.select("itemset").union(b.select("itemset")).distinct().count()


@pytest.mark.parametrize("limit", [1 << 28, 200])
def test_classes_of_equal_transactions(spark, monkeypatch, limit):
    """Repeated transactions, classes in one task and dealt out, and every set that occurs, against plain counting."""
    baskets = [tuple(sorted({f"i{(7 * t + k * k) % 11}" for k in range(1 + t % 6)})) for t in range(300)] * 4
    c = Collection(spark.createDataFrame([("A", t, i) for t, b in enumerate(baskets) for i in b], "dataset string, tid long, item string"))
    want = Counter(x for b in baskets for k in range(1, len(b) + 1) for x in combinations(b, k))
    found = lambda alpha, engine: {r.itemset: r.cnt for r in c.decoded(mining.mine_frequent(c["A"], alpha, None, engine)).collect()}
    monkeypatch.setattr(mining, "CLASS_BYTES", limit)
    often = {"|".join(x): n for x, n in want.items() if n * 50 >= len(baskets)}
    assert any(x.count("|") > 1 for x in often)
    for engine in ("grow", "vertical"):
        assert found(Decimal("0.02"), engine) == often
    assert found(Decimal(1) / len(baskets) / 2, "levelwise") == {"|".join(x): n for x, n in want.items()}
    monkeypatch.setattr(mining, "MAX_BROADCAST_BYTES", 16)  # too many items for pairs on the driver: nothing is lost
    assert found(Decimal("0.02"), "vertical") == often
    c.close()
