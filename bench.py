"""Batch times of the evaluation methods and cache settings; prints one JSON line.

BENCH_SF_DIR: the tables (default /root/testdata/sf0.1).  BENCH_CPUS: threads.
--full PATH measures the whole matrix (both workloads, all batch sizes, the cache
curve) instead; each cell becomes a JSON line of PATH once it is measured.
--queries N takes the first N queries of each workload, --cells SQ-I,GQ-IV only
these methods and settings, --workloads random,sessions,curve only these.
"""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession

from multimine.engine import CachePolicy, MiningSession
from multimine.operators import mining
from multimine.operators.encode import Collection
from multimine.sources.datasets import GROUPS
from multimine.workload import Measures, batches, random_queries, session_queries, speedup

FOLDER = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
GROUP_OF = {"sparse": "basket_perturbed", "dense": "orders_dense"}
LEVEL = {"sparse": "0.03", "dense": "0.6"}
HEADLINE = [("SQ", "I"), ("LQ", "I"), ("GQ", "I"), ("GQ", "II"), ("GQ", "III"), ("LQ", "IV"), ("GQ", "IV")]
MATRIX = [("SQ", "I"), *((m, s) for s in ("I", "II", "III", "IV") for m in ("LQ", "GQ"))]


def run(collection: Collection, kind: str, queries: list, size: int, method: str, setting: str) -> Measures:
    levels = dict.fromkeys("ABCD", LEVEL[kind])
    for ref in collection.refs.values():  # counts of single items are part of the work
        ref.histogram.clear()
    session = MiningSession(collection, CachePolicy.setting(setting, levels))
    return Measures.of([session.run_batch(b, method) for b in batches(queries, size)])


def option(name: str, default: str) -> str:
    return sys.argv[sys.argv.index(name) + 1] if name in sys.argv else default


def main() -> None:
    began = time.perf_counter()
    spark = (SparkSession.builder.master(f"local[{os.environ.get('BENCH_CPUS', '8')}]").appName("bench").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "8g")
             .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").config("spark.sql.execution.arrow.pyspark.enabled", "true").getOrCreate())
    spark.sparkContext.setLogLevel("ERROR")
    full = option("--full", "")
    most, cells, wanted = int(option("--queries", "0")) or None, option("--cells", ""), option("--workloads", "random,sessions,curve").split(",")
    matrix = [tuple(c.split("-")) for c in cells.split(",")] if cells else MATRIX
    seconds, notes = {}, {}

    def note(kind: str, m: Measures, **what) -> None:
        line = {"kind": kind, **what, **m.__dict__}
        print(kind, *what.values(), round(m.batch_seconds, 2), round(time.perf_counter() - began), file=sys.stderr, flush=True)
        with open(full, "a") as f:
            f.write(json.dumps(line) + "\n")

    if full:
        open(full, "w").close()
    for kind, group in GROUP_OF.items():
        t = time.perf_counter()
        collection = Collection(GROUPS[group](spark, FOLDER), list("ABCD"))
        for ref in collection.refs.values():
            ref.blocks.count()
        seconds[f"{kind}_encode"] = round(time.perf_counter() - t, 3)
        queries = random_queries(kind, 24, seed=1)
        short = queries[:6]
        run(collection, kind, short[:2], 2, "GQ", "I")  # compiles code
        for method, setting in [] if full else HEADLINE:
            m = run(collection, kind, short, 6, method, setting)
            seconds[f"{kind}_random_b6_{method.lower()}_{setting.lower()}"] = round(m.batch_seconds, 3)
            print(kind, method, setting, round(m.batch_seconds, 2), round(time.perf_counter() - began), file=sys.stderr, flush=True)
            notes[f"{kind}_{method.lower()}_{setting.lower()}"] = {"operators": m.operators, "scans": m.scans, "candidates": m.candidates, "precolored": round(m.precolored_share, 3)}
        t = time.perf_counter()
        for name in [] if full else ["levelwise", "two_scan"]:
            mining.mine_frequent(collection["A"], LEVEL[kind], engine=name).write.format("noop").mode("overwrite").save()
            seconds[f"{kind}_mine_{name}"] = round(time.perf_counter() - t, 3)
            t = time.perf_counter()
        if full:
            made = {"random": queries[:most], "sessions": session_queries(kind)[:most]}
            for workload in [w for w in made if w in wanted]:
                for size in (2, 3, 4, 6):
                    for method, setting in matrix:
                        note(kind, run(collection, kind, made[workload], size, method, setting), workload=workload, batch=size, method=method, setting=setting)
            if kind == "dense" and "curve" in wanted:
                for count in [n for n in (24, 48, 96, 144) if n <= len(made["sessions"])]:
                    for size in (1, 2, 3, 4, 6):
                        note(kind, run(collection, kind, made["sessions"][:count], size, "GQ", "III"), workload="curve", queries=count, batch=size)
        collection.close()
    if full:
        print(json.dumps({"metric": "seconds to measure the matrix", "value": round(time.perf_counter() - began, 1), "unit": "sec", "queries": seconds, "sf": FOLDER.rsplit("sf", 1)[-1]}))
        return spark.stop()
    gains = {f"{k}_{m}": round(speedup([seconds[f"{k}_random_b6_sq_i"]], [seconds[f"{k}_random_b6_{m}"]]), 2) for k in GROUP_OF for m in ("lq_i", "gq_i", "lq_iv", "gq_iv")}
    print(json.dumps({"metric": "seconds a batch of 6 random queries takes, merged plan with cache and pre-computation, sparse baskets", "value": seconds["sparse_random_b6_gq_iv"], "unit": "sec", "queries": seconds, "speedups": gains, "measures": notes, "total": round(time.perf_counter() - began, 1), "sf": FOLDER.rsplit("sf", 1)[-1]}))
    spark.stop()


if __name__ == "__main__":
    main()
