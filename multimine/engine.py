"""Running plans, batches of queries and sessions."""

from __future__ import annotations

import threading
from bisect import bisect_left
from collections import deque
from collections.abc import Callable, Iterable
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field
from decimal import Decimal
from functools import reduce
from time import perf_counter

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .cache import PatternCache
from .operators import mining
from .operators.answer import select_answer
from .operators.encode import Collection
from .operators.view import frequency_view
from .plans.frontend import MiningQuery, mine_sql
from .plans.grid import merge_all
from .plans.planner import MineFrequent, Step, cost_by_support, cost_calibrated, plan_frequent_only, plan_two_phase, support_cost
from .plans.predicate import NotAdmissible, datasets_of, least_count
from .plans.share import order_greedily


@dataclass(frozen=True)
class CachePolicy:
    """Pre-computed levels by dataset, and whether results are kept from batch to batch."""

    precompute: tuple[tuple[str, Decimal], ...] = ()
    keep_results: bool = False

    @classmethod
    def setting(cls, number: str, levels: dict[str, Decimal]) -> CachePolicy:
        """I: neither, II: pre-computation, III: caching, IV: both."""
        return cls(tuple(sorted(levels.items())) if number in ("II", "IV") else (), number in ("III", "IV"))


@dataclass
class BatchRun:
    """What evaluating one batch took."""

    method: str
    queries: int
    seconds: float = 0.0
    operators: int = 0
    dropped: int = 0
    cost: float = 0.0
    precolored: int = 0
    cells: int = 0
    counters: dict[str, int] = field(default_factory=dict)
    steps: list[Step] = field(default_factory=list)
    answers: list[DataFrame] = field(default_factory=list)


class Engine:
    """Executes steps on a collection and stores what they find."""

    def __init__(self, collection: Collection, engine: str = "levelwise", parallel: bool = True):
        self.collection, self.engine, self.parallel = collection, engine, parallel
        self.domain = mining.SEQUENCES if collection.ordered else mining.ITEMSETS
        self.lock = threading.Lock()

    def run_step(self, step: Step, cache: PatternCache) -> int:
        ref = self.collection[step.dataset]
        if isinstance(step, MineFrequent):
            found = self.domain.frequent(ref, step.alpha, step.max_len, self.engine, cache.known(step.dataset))
        else:
            within = cache.matching(step.within)
            if isinstance(within, list) and self.domain is not mining.ITEMSETS:
                within = self.collection.spark.createDataFrame([(list(s),) for s in within], "itemset array<int>")
            if isinstance(within, list):
                if step.max_len is not None:
                    within = [s for s in within if len(s) <= step.max_len]
                least = max(1, least_count(step.alpha, ref.n))
                found = mining.to_frame(self.collection.spark, mining.within_sets(ref, least, within) if ref.n else [])
            else:
                found = self.domain.within(ref, step.alpha, within, step.max_len)
        with self.lock:
            n = cache.record(step, found)
            mining.COUNTERS.itemsets += n
        return n

    def execute(self, steps: Iterable[Step], cache: PatternCache) -> None:
        """Whole-dataset steps first and side by side (they don't depend on each other), restricted ones in order."""
        steps = list(steps)
        seeds = [s for s in steps if isinstance(s, MineFrequent)]
        if self.parallel and len(seeds) > 1:
            with ThreadPoolExecutor(min(4, len(seeds))) as pool:
                run = inheritable_thread_target(self.collection.spark)(self.run_step)
                for f in [pool.submit(run, s, cache) for s in seeds]:
                    f.result()
        else:
            for s in seeds:
                self.run_step(s, cache)
        for s in steps:
            if not isinstance(s, MineFrequent):
                self.run_step(s, cache)


class MiningSession:
    """Datasets, a cache and a policy; queries go through ``submit`` and ``run``, or straight through ``answer``."""

    def __init__(self, collection: Collection, policy: CachePolicy = CachePolicy(), engine: str = "levelwise", max_len: int | None = None, cost: Callable = cost_by_support):
        """cost: what planning minimises; ``calibrated`` gives one from the datasets' own item counts."""
        self.collection, self.policy, self.max_len, self.cost = collection, policy, max_len, cost
        self.engine = Engine(collection, engine)
        self.queue = QueryQueue()
        self.base = self._new_cache()
        for d, alpha in policy.precompute:
            self.engine.run_step(MineFrequent(d, Decimal(str(alpha)), max_len), self.base)

    def calibrated(self) -> Callable:
        """Plan by the number of items that are frequent at a threshold, from the datasets' histograms, each of them sorted once."""
        sorted_counts = {d: sorted(mining.item_counts(r).values()) for d, r in self.collection.refs.items()}
        self.cost = cost_calibrated(lambda d, t: len(sorted_counts[d]) - bisect_left(sorted_counts[d], max(1, least_count(t, self.collection.sizes[d]))))
        return self.cost

    def _new_cache(self) -> PatternCache:
        return PatternCache(self.collection.spark, self.collection.sizes)

    def _batch_cache(self) -> PatternCache:
        """The shared cache if results are kept, else one with the pre-computed patterns only."""
        if self.policy.keep_results:
            return self.base
        fresh = self._new_cache()
        fresh.counts = {d: dict(x) for d, x in self.base.counts.items()}
        fresh.files = {d: list(x) for d, x in self.base.files.items()}
        fresh.summary = self.base.summary
        return fresh

    def parse(self, query: MiningQuery | str) -> MiningQuery:
        q = mine_sql(query, self.collection) if isinstance(query, str) else query
        return q if q.max_len is not None or self.max_len is None else MiningQuery(q.condition, q.datasets, q.shown, self.max_len)

    def submit(self, query: MiningQuery | str) -> int:
        return self.queue.submit(self.parse(query))

    def run(self, size: int, method: str = "GQ") -> BatchRun:
        """Evaluate the next ``size`` queries of the queue."""
        return self.run_batch(self.queue.next_batch(size), method)

    def run_batch(self, queries: list[MiningQuery | str], method: str = "GQ", materialise: bool = True) -> BatchRun:
        """SQ: each query alone; LQ: plans apart, less what others give; GQ: one merged grid; FQ: unrestricted steps only."""
        queries = [self.parse(q) for q in queries]
        out = BatchRun(method, len(queries))
        mining.COUNTERS.reset()
        began = perf_counter()
        grids = [q.grid() for q in queries]
        caches: list[PatternCache] = []
        if method in ("SQ", "FQ"):
            shared = self._batch_cache() if self.policy.keep_results else None
            for g in grids:
                cache = shared or self._batch_cache()
                known = cache.precolor(g)
                plan = plan_two_phase(g, known, self.cost) if method == "SQ" else plan_frequent_only(g, known)
                self._run(plan, cache, out, len(known), len(g.cells()))
                caches.append(cache)
        elif method == "LQ":
            cache = self._batch_cache()
            plans = []
            for g in grids:
                known = cache.precolor(g)
                out.precolored += len(known)
                out.cells += len(g.cells())
                plans.append(plan_two_phase(g, known, self.cost))
            schedule = order_greedily(plans)
            out.dropped = schedule.saved
            for kept in schedule.kept:
                self._run(list(kept), cache, out, 0, 0)
            for gone in schedule.dropped:
                for step in gone:  # what was read off others is known as well
                    cache.summary = merge_all([cache.summary, _grid(step)])
            caches = [cache] * len(queries)
        elif method == "GQ":
            cache = self._batch_cache()
            whole = merge_all(grids)
            known = cache.precolor(whole)
            self._run(plan_two_phase(whole, known, self.cost), cache, out, len(known), len(whole.cells()))
            caches = [cache] * len(queries)
        else:
            raise ValueError(f"unknown method {method}")
        for q, g, cache in zip(queries, grids, caches, strict=True):
            answer = select_answer(cache.needed(g, q.datasets), q, self.collection.sizes)
            out.answers.append(answer)
        if materialise and out.answers:
            # one job for the whole batch
            rows = [a.select(F.lit(i).alias("query_id"), "itemset", F.to_json(F.struct(*(c for c in a.columns if c != "itemset"))).alias("counts")) for i, a in enumerate(out.answers)]
            reduce(DataFrame.union, rows).write.format("noop").mode("overwrite").save()
        out.seconds = perf_counter() - began
        out.counters = mining.COUNTERS.as_dict()
        return out

    def _run(self, plan: list[Step], cache: PatternCache, out: BatchRun, known: int, cells: int) -> None:
        self.engine.execute(plan, cache)
        out.steps += plan
        out.operators += len(plan)
        out.cost += float(support_cost(plan))
        out.precolored += known
        out.cells += cells

    def answer(self, query: MiningQuery | str, fill: str = "necessary", method: str = "GQ", allow_enumeration: bool = False) -> DataFrame:
        """The answer of one query, decoded, with the sizes of its datasets.

        fill ``complete`` counts what the plan left unknown in one more
        restricted step for each dataset.  A query that isn't admissible can be
        answered by enumeration up to its ``max_len`` items.
        """
        q = self.parse(query)
        try:
            out = self.run_batch([q], method, materialise=False).answers[0]
        except NotAdmissible:
            if not (allow_enumeration and q.max_len):
                raise
            return self.decoded(self.enumerate(q), q)
        if fill == "complete":
            out = self.complete(out, q)
        return self.decoded(out, q)

    def complete(self, answer: DataFrame, q: MiningQuery) -> DataFrame:
        members = answer.select("itemset").persist()
        for d in q.datasets:
            counts = self.engine.domain.within(self.collection[d], Decimal(0), members, q.max_len).select("itemset", F.col("cnt").alias("now"))
            answer = answer.join(counts, "itemset", "left").withColumn(f"cnt_{d}", F.coalesce(f"cnt_{d}", "now", F.lit(0))).drop("now")
        return answer

    def enumerate(self, q: MiningQuery) -> DataFrame:
        from .operators.answer import condition

        view = frequency_view(self.collection.baskets, datasets_of(q.condition), q.max_len)
        return view.where(condition(q.condition, self.collection.sizes))

    def decoded(self, answer: DataFrame, q: MiningQuery) -> DataFrame:
        names = [d for d in q.datasets if f"cnt_{d}" in answer.columns]
        out = self.collection.decoded(answer.withColumn("len", F.size("itemset")))
        return out.select("itemset", "len", *(F.col(f"cnt_{d}").cast("long").alias(f"cnt_{d}") for d in names), *(F.lit(self.collection.sizes[d]).cast("long").alias(f"n_{d}") for d in names))


def _grid(step: Step):
    from .plans.share import grid_of_op

    return grid_of_op(step)


class QueryQueue:
    """Queries in the order they came; safe to fill from several threads."""

    def __init__(self):
        self.held: deque[MiningQuery] = deque()
        self.lock, self.count = threading.Lock(), 0

    def submit(self, query: MiningQuery) -> int:
        with self.lock:
            self.held.append(query)
            self.count += 1
            return self.count

    def next_batch(self, size: int) -> list[MiningQuery]:
        with self.lock:
            return [self.held.popleft() for _ in range(min(size, len(self.held)))]

    def __len__(self) -> int:
        return len(self.held)


def open_session(spark: SparkSession, folder: str, group: str, setting: str = "I", level: str = "0.03", max_len: int | None = None, engine: str = "levelwise") -> MiningSession:
    """A session over a group of datasets, under one of the four cache settings; ``max_len`` cuts patterns only if it is given."""
    from .sources.datasets import GROUPS

    collection = Collection(GROUPS[group](spark, folder))
    return MiningSession(collection, CachePolicy.setting(setting, dict.fromkeys(collection.refs, Decimal(level))), engine, max_len)
