"""Experiments run and show what is reported of them."""

import argparse

from tsubset.plans.experiments import EXPERIMENTS

ARGS = argparse.Namespace(scale=1024, sf="/root/testdata/sf0.001")


def run(spark, name):
    return list(EXPERIMENTS[name](spark, ARGS))


def test_computed_sweeps(spark):
    rows = run(spark, "memory_computed")
    for op in ("semi", "anti", "difference_all"):
        for variant in ("grace", "hybrid"):
            own = [r["total_s"] for r in rows if (r["op"], r["variant"]) == (op, variant)]
            assert len(own) == 6 and own == sorted(own, reverse=True)
    for r in run(spark, "seeks_split"):
        if r["variant"] == "grace" or r["memory_kb"] == 512:
            assert abs(r["seeks"] / r["published"] - 1) < 0.03


def test_pairs_per_key(spark):
    assert [r["per_key"] for r in run(spark, "pairs_per_key")] == [16, 1024]


def test_fragments_grow_with_pieces(spark):
    rows = run(spark, "fragments")
    assert [r["pieces_per_left"] for r in rows] == [r["pieces"] for r in rows]


def test_runs(spark):
    assert [r["variant"] for r in run(spark, "kept_or_written")] == ["grace", "hybrid"]
    assert len(run(spark, "strategies")) == 13
    assert len(run(spark, "memory_run")) == 4 and spark.conf.get("spark.sql.windowExec.buffer.spill.threshold")
