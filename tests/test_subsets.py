"""All sets that occur, of transactions of any length, made of rests of transactions that are added up item by item."""

from collections import Counter
from decimal import Decimal
from itertools import combinations
from pathlib import Path

import duckdb
import numpy as np
import pytest

from multimine.operators import mining
from multimine.operators.encode import Collection
from multimine.queries import mining as queries
from multimine.sources.datasets import GROUPS, brands

FOLDER = "/root/testdata/sf0.001"


def subsets_of(baskets, max_len=None):
    out = Counter()
    for b, n in baskets.items():
        for k in range(1, min(len(b), max_len or len(b)) + 1):
            for s in combinations(b, k):
                out[s] += n
    return out


def rows_of(df):
    rows = df.collect()
    assert all(r.len == len(r.itemset) for r in rows)
    out = {tuple(r.itemset): r.cnt for r in rows}
    assert len(out) == len(rows)
    return out


@pytest.fixture(scope="module")
def long_baskets():
    rng = np.random.default_rng(5)
    drawn = [rng.choice(22, n, replace=False).tolist() for n in (*rng.integers(1, 6, 60), 13, 14)]
    return [sorted(b) for b in (*drawn, *drawn[:20])]


@pytest.mark.parametrize("max_len", [None, 1, 3])
@pytest.mark.parametrize("masked", [True, False])
def test_subsets_of_long_transactions_need_no_candidates(spark, monkeypatch, long_baskets, max_len, masked):
    from multimine.operators import encode

    monkeypatch.setattr(encode, "MAX_MASK_ITEMS", 512 if masked else 0)
    c = Collection(spark.createDataFrame([("A", t, f"i{x:02}") for t, b in enumerate(long_baskets) for x in b], "dataset string, tid long, item string"))
    assert (c["A"].equal is not None) == masked
    name = {x: i for i, x in enumerate(c.items)}
    want = subsets_of(Counter(tuple(sorted(name[f"i{x:02}"] for x in b)) for b in long_baskets), max_len)
    mining.COUNTERS.reset()
    assert rows_of(mining.mine_frequent(c["A"], Decimal(1) / c.sizes["A"] / 2, max_len)) == want
    assert mining.COUNTERS.candidates == 0 and mining.COUNTERS.scans == 1
    monkeypatch.setattr(mining, "SUBSET_ROWS", 7)  # classes are dealt to several tasks
    assert rows_of(mining.mine_frequent(c["A"], Decimal(1) / c.sizes["A"] / 2, max_len)) == want


@pytest.mark.parametrize("held", [1 << 20, 50, 1])
@pytest.mark.parametrize("max_len", [None, 2])
def test_subset_sums_go_on_part_by_part(monkeypatch, long_baskets, held, max_len):
    monkeypatch.setattr(mining, "SUBSET_ROWS", held)
    baskets = Counter(tuple(x + 42 for x in b) for b in long_baskets)  # up to the last bit
    masks = np.array([sum(1 << (63 - x) for x in b) for b in baskets], np.uint64)
    parts = list(mining.subset_sums(masks, np.array(list(baskets.values())), 0, max_len))
    assert (len(parts) > 1) == (held < 1 << 20)
    want = {s: n for s, n in subsets_of(baskets, max_len).items()}
    first = {s: sum(n for b, n in baskets.items() if b[0] == s[0] and set(s) <= set(b)) for s in want}
    got = Counter()
    for sets, counts in parts:
        for m, n in zip(sets.tolist(), counts.tolist(), strict=True):
            s = tuple(i for i in range(64) if m >> (63 - i) & 1)
            assert s not in got
            got[s] = n
    assert got == {s: n for s, n in first.items() if n}


def test_more_items_than_an_integer_has_bits(spark):
    baskets = [tuple(range(t, 70, 9)) for t in range(9)] + [(0, 69), (0, 69)]
    c = Collection(spark.createDataFrame([("A", t, f"i{x:02}") for t, b in enumerate(baskets) for x in b], "dataset string, tid long, item string"))
    name = {x: i for i, x in enumerate(c.items)}
    assert rows_of(mining.mine_frequent(c["A"], Decimal("0.01"))) == subsets_of(Counter(tuple(sorted(name[f"i{x:02}"] for x in b)) for b in baskets))


def test_names_may_be_read_elsewhere(spark):
    frame = spark.createDataFrame([(d, t, f"i{t % 5}{d}") for d in "AB" for t in range(30)] + [("A", 3, None), ("B", 4, "i1A")], "dataset string, tid long, item string")
    more = spark.createDataFrame([(f"i{i}{d}",) for d in "ABC" for i in range(40)] + [(None,)], "item string")
    plain, told = Collection(frame), Collection(frame, names=more)
    assert told.items == plain.items and told.sizes == plain.sizes
    assert told.dictionary.sort("id").collect() == plain.dictionary.sort("id").collect()
    for d in "AB":
        assert {r.tid: r["items"] for r in told[d].baskets.collect()} == {r.tid: r["items"] for r in plain[d].baskets.collect()}
    assert Collection(frame, names=more.where("item = ''")).items == plain.items


def test_brands_are_told_before_the_lines_are_read(spark, monkeypatch):
    rows = GROUPS["brand_only"](spark, FOLDER)
    assert Counter(rows.collect()) == Counter(GROUPS["basket_region"](spark, FOLDER).where("item LIKE 'Brand#%'").collect())
    assert {r.item for r in rows.select("item").distinct().collect()} <= {r.item for r in brands(spark, FOLDER).select("item").collect()}
    told = []
    init = Collection.__init__
    monkeypatch.setattr(Collection, "__init__", lambda self, rows, *a, **k: (told.append(k.get("names")), init(self, rows, *a, **k))[1])
    db = duckdb.connect()
    for f in Path(FOLDER).glob("*.parquet"):
        db.execute(f"CREATE VIEW {f.stem} AS SELECT * FROM '{f}'")
    name = "frequency_view_all_lengths"
    assert sorted(map(tuple, queries.QUERIES[name](spark, FOLDER).collect())) == sorted(db.execute(queries.ORACLES[name]).fetchall())
    assert [x is not None for x in told] == [True]
