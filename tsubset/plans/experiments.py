"""The published experiments, re-expressed: memory, fragmentation and cardinality sweeps, six algorithms, ablations.

    python -m tsubset.plans.experiments [--scale 64] [--sf /root/testdata/sf0.01] [name ...]

Computed seconds come from the cost model; wall seconds from running the operators.  What stands for
main memory in a run are the buffers that sorts, windows and merge joins keep before they spill.
"""

from __future__ import annotations

import argparse
import time
from collections.abc import Callable, Iterator

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession

from ..operators.anti import seq_anti
from ..operators.bag import seq_difference_all
from ..operators.coalesce import coalesce_periods
from ..operators.semi import seq_join, seq_semi
from ..sources.derive import derive, fragmenting, w1, w2
from .costs import KB, MEMORIES, PUBLISHED, fragmentation, pairs_examined, simulate

Row = dict[str, object]
EXPERIMENTS: dict[str, Callable[[SparkSession, argparse.Namespace], Iterator[Row]]] = {}


def experiment(f):
    EXPERIMENTS[f.__name__] = f
    return f


def timed(df: DataFrame) -> float:
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return round(time.perf_counter() - began, 3)


@experiment
def memory_computed(spark, args):
    """Total computed seconds of the six algorithms over memory (falls as memory grows), and merge CPU."""
    for variant, op in PUBLISHED:
        for m in MEMORIES:
            r = simulate(op, variant, m)
            yield {"op": op, "variant": variant, "memory_kb": m // KB, "total_s": round(r.seconds(), 1), "merge_cpu_s": round(r.merge_cpu(), 2)}


@experiment
def seeks_split(spark, args):
    """Seeks, their seconds and the rest, beside the published figures."""
    for (variant, op), ends in PUBLISHED.items():
        for m, known in zip((MEMORIES[0], MEMORIES[-1]), ends, strict=True):
            r = simulate(op, variant, m)
            seek, rest = r.split()
            yield {"op": op, "variant": variant, "memory_kb": m // KB, "seeks": r.counters.rand_io, "published": known[0], "seek_s": round(seek, 1), "published_seek_s": known[1], "other_s": round(rest, 1), "published_other_s": known[2]}


@experiment
def memory_run(spark, args):
    """Wall seconds of the three operators while sort, window and merge-join buffers shrink."""
    keys = ("spark.sql.windowExec.buffer.spill.threshold", "spark.sql.sortMergeJoinExec.buffer.spill.threshold")
    before = {k: spark.conf.get(k) for k in keys}
    a, b = (x.persist(StorageLevel.DISK_ONLY) for x in w1(spark, args.scale))
    c, d = (x.persist(StorageLevel.DISK_ONLY) for x in w2(spark, args.scale))
    try:
        for rows in (1 << 10, 1 << 13, 1 << 16, 1 << 20):
            for k in keys:
                spark.conf.set(k, str(rows))
            yield {"buffer_rows": rows, "join_s": timed(seq_join(a, b, "k")), "semi_s": timed(seq_semi(a, b, "k")), "anti_s": timed(seq_anti(a, b, "k")), "difference_all_s": timed(seq_difference_all(c, d))}
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)
        for x in (a, b, c, d):
            x.unpersist()


@experiment
def kept_or_written(spark, args):
    """Prepared sides written to disk against kept in memory: an emulation of the two run-keeping variants."""
    for name, level in (("grace", StorageLevel.DISK_ONLY), ("hybrid", StorageLevel.MEMORY_ONLY)):
        a, b = (x.repartition("k").sortWithinPartitions("k", "vs").persist(level) for x in w1(spark, args.scale))
        a.count(), b.count()
        yield {"variant": name, "semi_s": timed(seq_semi(a, b, "k")), "anti_s": timed(seq_anti(a, b, "k", "merge")), "gap_s": timed(seq_anti(a, b, "k"))}
        a.unpersist(), b.unpersist()


@experiment
def fragments(spark, args):
    """Right pieces per left row: result size and seconds."""
    for pieces in (1, 2, 4, 8, 16, 32, 64):
        l, r = fragmenting(spark, 65_536 // args.scale, pieces)
        f = fragmentation(l, r, seq_anti(l, r, "k")).first()
        yield {"pieces": pieces, "out": f["out_rows"], "pieces_per_left": f["pieces_per_left"], "gap_s": timed(seq_anti(l, r, "k")), "merge_s": timed(seq_anti(l, r, "k", "merge"))}


@experiment
def cardinality(spark, args):
    """Doubling either side."""
    for left, right in ((1, 1), (2, 1), (4, 1), (1, 2), (1, 4)):
        l, _ = fragmenting(spark, 4096 * left, 4)
        _, r = fragmenting(spark, 4096 * right, 4)
        yield {"left": 4096 * left, "right": 16_384 * right, "semi_s": timed(seq_semi(l, r, "k")), "anti_s": timed(seq_anti(l, r, "k"))}


@experiment
def pairs_per_key(spark, args):
    """Pairs that a nested loop per key compares on both workloads: 16 and 1,024."""
    for name, (l, r) in (("semi, anti", w1(spark, args.scale)), ("difference_all", w2(spark, args.scale))):
        p = pairs_examined(l, r, "k").first()
        yield {"workload": name, "keys": p["keys"], "pairs": p["pairs"], "per_key": p["pairs"] / p["keys"]}


@experiment
def strategies(spark, args):
    """Every way to compute the anti-semi-join, on orders by customer."""
    s = derive(spark, args.sf, "cust_stay")
    l, r = s.where("id % 2 = 0"), s.where("id % 2 = 1")
    yield {"strategy": "sequenced join", "s": timed(seq_join(l, r, "k"))}
    for name in ("gap", "merge", "cogroup", "hash", "fold", "postprocess", "sliced", "sql", "cases"):
        yield {"strategy": name, "s": timed(seq_anti(l, r, "k", name))}
    yield {"strategy": "merge, right coalesced first", "s": timed(seq_anti(l, coalesce_periods(r, ["k"]), "k", "merge"))}
    yield {"strategy": "merge, left sorted by time", "s": timed(seq_anti(l, r, "k", "merge", left_time_sorted=True))}
    yield {"strategy": "merge, right not projected", "s": timed(seq_anti(l, r, "k", "merge", project_right=False))}


def main() -> None:
    p = argparse.ArgumentParser()
    p.add_argument("--scale", type=int, default=64)
    p.add_argument("--sf", default="/root/testdata/sf0.01")
    p.add_argument("names", nargs="*", default=[])
    args = p.parse_args()
    spark = SparkSession.builder.config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    for name in args.names or EXPERIMENTS:
        print(f"## {name}: {EXPERIMENTS[name].__doc__}")
        for row in EXPERIMENTS[name](spark, args):
            print("  " + "  ".join(f"{k}={v}" for k, v in row.items()), flush=True)


if __name__ == "__main__":
    main()
