"""Query templates, threshold draws, workloads, and the measures taken on them."""

from __future__ import annotations

import random
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame

from .engine import BatchRun
from .plans.frontend import MiningQuery
from .plans.predicate import Predicate, support

A, B, C, D = (support(x) for x in "ABCD")


def t0(a1, a2, b1, b2) -> Predicate:
    return A >= a1


def t1(a1, a2, b1, b2) -> Predicate:
    return (A >= a1) & (B >= a2)


def t2(a1, a2, b1, b2) -> Predicate:
    return ((A >= a1) | (B >= a2)) & (C < b1)


def t3(a1, a2, b1, b2) -> Predicate:
    return ((A >= a1) & (B < b1)) | ((B >= a2) & (A < b2))


def t4(a1, a2, b1, b2) -> Predicate:
    return ((A >= a1) & (B >= a2) & (C < b1) & (D < b1)) | ((C >= a1) & (D >= a2) & (A < b1) & (B < b2))


def t5(a1, a2, b1, b2) -> Predicate:
    return (A >= a1) & (B >= a1) & (C >= a1) & (D < b1)


def _one_high(a1, b1, names: str) -> Predicate:
    out = None
    for high in names:
        clause = support(high) >= a1
        for low in "ABCD":
            if low != high:
                clause = clause & (support(low) < b1)
        out = clause if out is None else out | clause
    return out


def t6(a1, a2, b1, b2) -> Predicate:
    return _one_high(a1, b1, "ABC")


def t6_full(a1, a2, b1, b2) -> Predicate:
    return _one_high(a1, b1, "ABCD")


def t6_own(a: tuple, b: tuple) -> Predicate:
    """The sixth template with a threshold of its own in each predicate: one dataset high, the others low.

    a, b: six positive and six negative thresholds, two of each for a clause;
    of a clause's low datasets the middle one takes a positive threshold.
    """
    out = None
    for i, (high, *low) in enumerate(((A, B, C, D), (B, A, C, D), (C, A, B, D))):
        clause = (high >= a[2 * i]) & (low[0] < b[2 * i]) & (low[1] < a[2 * i + 1]) & (low[2] < b[2 * i + 1])
        out = clause if out is None else out | clause
    return out


TEMPLATES = {"t0": t0, "t1": t1, "t2": t2, "t3": t3, "t4": t4, "t5": t5, "t6": t6, "t6_full": t6_full}
#: Ranges of positive and negative thresholds in thousandths: for sparse baskets and for dense records.
RANGES = {"sparse": ((20, 90), (10, 20)), "dense": ((600, 900), (100, 500))}


def query(name: str, thresholds, max_len: int | None = None) -> MiningQuery:
    return MiningQuery.of(TEMPLATES[name](*thresholds), "ABCD", max_len)


def draw(rng: random.Random, kind: str) -> tuple[str, str, str, str]:
    """a1, a2, b1, b2 in steps of a thousandth (sparse) or a hundredth (dense)."""
    (lo, hi), (nlo, nhi) = RANGES[kind]
    step = 1 if kind == "sparse" else 10
    up = [f"{rng.randrange(lo, hi + 1, step) / 1000:.3f}" for _ in range(2)]
    down = [f"{rng.randrange(nlo, nhi + 1, step) / 1000:.3f}" for _ in range(2)]
    return (*up, *down)


def draw_query(rng: random.Random, name: str, kind: str, max_len: int | None = None) -> MiningQuery:
    """A template with every threshold drawn: four for most, twelve for the sixth."""
    if name != "t6":
        return query(name, draw(rng, kind), max_len)
    rows = [draw(rng, kind) for _ in range(3)]
    return MiningQuery.of(t6_own(tuple(x for r in rows for x in r[:2]), tuple(x for r in rows for x in r[2:])), "ABCD", max_len)


def random_queries(kind: str, count: int = 24, seed: int = 1, max_len: int | None = None) -> list[MiningQuery]:
    """The first workload: templates and thresholds at random."""
    rng = random.Random(seed)
    names = ["t0", "t1", "t2", "t3", "t4", "t5", "t6"]
    return [draw_query(rng, rng.choice(names), kind, max_len) for _ in range(count)]


def session_queries(kind: str, sessions: int = 24, each: int = 6, seed: int = 2, max_len: int | None = None) -> list[MiningQuery]:
    """The second workload: sessions of one template each, dealt so that a batch takes from different sessions."""
    rng = random.Random(seed)
    names = ["t0", "t1", "t2", "t3", "t4", "t5", "t6"]
    rows = [[draw_query(rng, name, kind, max_len) for _ in range(each)] for name in (rng.choice(names) for _ in range(sessions))]
    return [row[i] for i in range(each) for row in rows]


def drift(name: str, start, steps: int, max_len: int | None = None) -> list[MiningQuery]:
    """One user's session: thresholds moved down step by step."""
    a1, a2, b1, b2 = (float(x) for x in start)
    return [query(name, tuple(f"{x * (1 - 0.05 * i):.6f}" for x in (a1, a2, b1, b2)), max_len) for i in range(steps)]


def batches(queries: list[MiningQuery], size: int) -> list[list[MiningQuery]]:
    return [queries[i : i + size] for i in range(0, len(queries), size)]


@dataclass(frozen=True)
class Measures:
    """Averages over the batches of a run."""

    batch_seconds: float
    per_query: float
    operators: float
    dropped: float
    support_cost: float
    precolored_share: float
    scans: float
    candidates: float

    @classmethod
    def of(cls, runs: list[BatchRun]) -> Measures:
        n, q = len(runs), sum(r.queries for r in runs)
        cells = sum(r.cells for r in runs)
        mean = lambda f: sum(map(f, runs)) / n
        return cls(mean(lambda r: r.seconds), sum(r.seconds for r in runs) / q, mean(lambda r: r.operators), mean(lambda r: r.dropped), mean(lambda r: r.cost),
                   sum(r.precolored for r in runs) / max(1, cells), mean(lambda r: r.counters["scans"]), mean(lambda r: r.counters["candidates"]))


def reused_subplans(frame: DataFrame) -> int:
    """How many subplans the optimiser shares in a query: only equal ones, never one that another contains."""
    return frame._jdf.queryExecution().executedPlan().toString().count("ReusedExchange")


def speedup(base: list[float], own: list[float]) -> float:
    """Mean over batch sizes of the base's time over the method's."""
    return sum(b / o for b, o in zip(base, own, strict=True)) / len(own)


def setting_gain(plain: dict[str, list[float]], cached: dict[str, list[float]]) -> float:
    """The mean speed-up of a setting over Setting I, over the plan kinds (LQ, GQ) and batch sizes, of one plan kind at a time."""
    return sum(speedup(plain[m], cached[m]) for m in cached) / len(cached)


def cache_curve(run: Callable[[list[MiningQuery]], list[BatchRun]], queries: list[MiningQuery], counts: list[int]) -> list[tuple[int, float]]:
    """(queries so far, seconds a query) as a session with a kept cache goes on."""
    return [(n, sum(r.seconds for r in runs) / n) for n in counts for runs in [run(queries[:n])]]
