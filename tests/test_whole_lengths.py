"""Without a cap patterns of every length are answered; a cap holds only where it is given."""

import inspect
from collections import Counter
from itertools import combinations
from pathlib import Path

import duckdb
import pytest

from bench import run
from multimine.engine import open_session
from multimine.operators.encode import Collection
from multimine.plans.frontend import MiningQuery
from multimine.plans.predicate import support
from multimine.queries import mining
from multimine.sources.datasets import GROUPS
from multimine.workload import drift, query, random_queries, session_queries

FOLDER = "/root/testdata/sf0.001"
SQL = "SELECT F.I, F.A, F.B FROM Frequency(I, A, B) F WHERE F.A >= 0.8 AND F.B >= 0.8"


def test_sessions_answer_patterns_of_every_length(spark):
    baskets = {}
    for r in GROUPS["orders_dense"](spark, FOLDER).where("dataset IN ('A', 'B')").collect():
        baskets.setdefault((r.dataset, r.tid), set()).add(r.item)
    sizes, counts = Counter(d for d, _ in baskets), {}
    single = Counter((d, x) for (d, _), b in baskets.items() for x in b)
    often = {x for _, x in single if all(10 * single[d, x] >= 8 * sizes[d] for d in "AB")}
    for (d, _), b in baskets.items():
        own = sorted(b & often)
        for k in range(1, len(own) + 1):
            for s in combinations(own, k):
                counts.setdefault("|".join(s), Counter())[d] += 1
    want = {s: (c["A"], c["B"]) for s, c in counts.items() if all(10 * c[d] >= 8 * sizes[d] for d in "AB")}
    assert any(s.count("|") > 2 for s in want)
    session = open_session(spark, FOLDER, "orders_dense", level="0.8")
    assert {r.itemset: (r.cnt_A, r.cnt_B) for r in session.answer(SQL).collect()} == want
    capped = open_session(spark, FOLDER, "orders_dense", level="0.8", max_len=2)
    assert {r.itemset for r in capped.answer(SQL).collect()} == {s for s in want if s.count("|") < 2}


def test_workloads_have_no_cap_of_their_own(spark):
    made = [query("t1", mining.USUAL), *random_queries("sparse", 3), *session_queries("dense", 2, 2), *drift("t1", ("0.1", "0.1", "0.1", "0.1"), 2)]
    assert {q.max_len for q in made} == {None}
    assert inspect.signature(mining.session).parameters["max_len"].default is None
    rows = [(d, t, x) for d in "ABCD" for t in range(4) for x in "pqrst"]
    collection = Collection(spark.createDataFrame(rows, "dataset string, tid long, item string"), list("ABCD"))
    a = support("A")
    assert run(collection, "dense", [MiningQuery.of(a >= "0.9", "A")], 1, "GQ", "IV").precolored_share == 1


@pytest.mark.parametrize("name", ["mq_whole_t3", "mq_whole_dense_t5", "sf_whole_two_scan", "cf_whole_count"])
def test_whole_queries_agree_with_recursive_sql(spark, name):
    db = duckdb.connect()
    for f in Path(FOLDER).glob("*.parquet"):
        db.execute(f"CREATE VIEW {f.stem} AS SELECT * FROM '{f}'")
    got = sorted(map(tuple, mining.QUERIES[name](spark, FOLDER).collect()))
    assert got == sorted(db.execute(mining.ORACLES[name]).fetchall())
    assert any(r[0].count("|") > 2 for r in got)
