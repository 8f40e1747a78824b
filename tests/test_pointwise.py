"""Every operator, mode and strategy against its definition at each instant."""

from collections import Counter

import pytest
from brute import SCHEMA, at, bags, collected, instants, same
from pyspark.sql import functions as F

from tsubset.operators.anti import seq_anti
from tsubset.operators.bag import seq_difference_all, seq_intersection_all
from tsubset.operators.coalesce import clip, coalesce_periods, multiplicity, period_set, snapshot_equal
from tsubset.operators.joins import seq_full_outer, seq_left_outer
from tsubset.operators.semi import seq_join, seq_semi
from tsubset.operators.setops import seq_difference, seq_intersection, seq_union, seq_union_all
from tsubset.plans import baselines, kernels, planner

KEYED = (1, 2)


def frames(spark, seed, **kw):
    left, right = bags(seed, **kw)
    return left, right, spark.createDataFrame(left, SCHEMA), spark.createDataFrame(right, SCHEMA)


def keys_at(rows, t):
    return Counter(r[0] for r in rows if r[0] is not None and r[2] <= t and (r[3] is None or t < r[3]))


def anti_at(left, right, t):
    here = keys_at(right, t)
    return {r: n for r, n in at(left, t).items() if r[0] is None or r[0] not in here}


STRATEGIES = ["gap", "merge", "cogroup", "hash", "fold", "postprocess", "sql", "cases", "nested", "sliced", "auto"]


@pytest.mark.parametrize("strategy", STRATEGIES)
def test_anti(spark, strategy):
    left, right, l, r = frames(spark, 1)
    out = collected(seq_anti(l, r, "k", strategy))
    same(out, lambda t: anti_at(left, right, t), instants(left, right))
    assert all(e is None or s < e for *_, s, e in out)


def test_anti_options(spark):
    left, right, l, r = frames(spark, 2)
    times = instants(left, right)
    for out in (
        seq_anti(l, r, "k", "gap", materialise_right=True),
        seq_anti(l, r, "k", "merge", left_time_sorted=True),
        seq_anti(l, r, "k", "merge", project_right=False),
        seq_anti(l, coalesce_periods(r, ["k"]), "k", "merge"),
        seq_anti(l, r, "k", "sliced", slices=5),
    ):
        same(collected(out), lambda t: anti_at(left, right, t), times)


def test_anti_coalesced_when_left_is(spark):
    _, _, l, r = frames(spark, 3)
    once = coalesce_periods(l).select(*l.columns)
    out = seq_anti(once, r, "k")
    assert sorted(map(str, collected(out))) == sorted(map(str, collected(coalesce_periods(out).select(*l.columns))))


def test_other_key_names_and_two_keys(spark):
    left, right, l, r = frames(spark, 4, nulls=0)
    times = instants(left, right)
    r2 = r.withColumnsRenamed({"k": "q", "x": "y"})

    def expected(t):
        here = {r[:2] for r in right if r[2] <= t and (r[3] is None or t < r[3])}
        return {x: n for x, n in at(left, t).items() if x not in here}

    for s in ("gap", "merge", "sql", "fold"):
        same(collected(seq_anti(l, r2, [("k", "q"), ("x", "y")], s)), expected, times)


def test_semi_modes(spark):
    left, right, l, r = frames(spark, 5)
    times = instants(left, right)

    def per_match(t):
        here = keys_at(right, t)
        return {x: n * here[x[0]] for x, n in at(left, t).items() if x[0] is not None}

    def snapshot(t):
        here = keys_at(right, t)
        return {x: n for x, n in at(left, t).items() if x[0] in here}

    for out in (seq_semi(l, r, "k"), seq_semi(l, r, "k", hint="shuffle_hash"), seq_semi(l, r, "k", project_right=False), kernels.merge_semi(l, r, "k"), baselines.sql_semi(l, r, "k"), baselines.sql_semi(l, r, "k", "cases"), baselines.nested_semi(l, r, "k"), planner.range_join(l, r, "k", 3)):
        same(collected(out), per_match, times)
    same(collected(seq_semi(l, r, "k", "snapshot")), snapshot, times)
    same(collected(seq_semi(l, r, "k", "coalesced")), lambda t: {x: 1 for x in snapshot(t)}, times)


def test_not_in(spark):
    left, right, l, r = frames(spark, 6, cases=1, most=12, keys=3)
    for seed in range(6, 12):
        left, right, l, r = frames(spark, seed, cases=1, most=12, keys=3, domain=40, width=8, opens=0.02)

        def expected(t, left=left, right=right):
            here = [x[0] for x in right if x[2] <= t and (x[3] is None or t < x[3])]
            out = {}
            for x, n in at(left, t).items():
                if not here or (x[0] is not None and None not in here and x[0] not in here):
                    out[x] = n
            return out

        same(collected(seq_anti(l, r, "k", null_aware=True)), expected, instants(left, right))


def bag_at(left, right, t, kind):
    a, b = at(left, t), at(right, t)
    return {x: max(a[x] - b[x], 0) if kind == "difference" else min(a[x], b[x]) for x in a}


@pytest.mark.parametrize("kind", ["difference", "intersection"])
@pytest.mark.parametrize("strategy", ["sweep", "merge", "sql", "sliced", "two_level"])
def test_bags(spark, kind, strategy):
    left, right, l, r = frames(spark, 20, most=8)
    op = seq_difference_all if kind == "difference" else seq_intersection_all
    out = collected(op(l, r, strategy=strategy, form="rows").select("k", "x", "vs", "ve"))
    same(out, lambda t: bag_at(left, right, t, kind), instants(left, right))


def test_bag_forms_and_bounds(spark):
    left, right, l, r = frames(spark, 21, most=8)
    for op in (seq_difference_all, seq_intersection_all):
        rows = op(l, r, form="rows")
        mult = op(l, r, form="multiplicity")
        again = multiplicity(rows)
        assert sorted(map(str, collected(mult))) == sorted(map(str, collected(again)))
        by_kernel = op(l, r, strategy="merge", form="merge_order")
        assert snapshot_equal(rows, by_kernel).isEmpty()
        assert rows.count() <= by_kernel.count() <= len(left) + len(right)
    composed = seq_intersection_all(l, r, "two_differences", form="multiplicity")
    assert sorted(map(str, collected(composed))) == sorted(map(str, collected(seq_intersection_all(l, r, form="multiplicity"))))
    with pytest.raises(ValueError):
        seq_difference_all(l, r, pre_coalesce="left")


def test_set_operators(spark):
    left, right, l, r = frames(spark, 22)
    times = instants(left, right)
    same(collected(seq_difference(l, r)), lambda t: {x: 1 for x in at(left, t) if x not in at(right, t)}, times)
    same(collected(seq_difference(l, r, distinct=False)), lambda t: {x: n for x, n in at(left, t).items() if x not in at(right, t)}, times)
    same(collected(seq_intersection(l, r)), lambda t: {x: 1 for x in at(left, t) if x in at(right, t)}, times)
    same(collected(seq_union(l, r)), lambda t: {x: 1 for x in at(left, t) + at(right, t)}, times)
    same(collected(seq_union_all(l, r)), lambda t: at(left, t) + at(right, t), times)


def test_joins(spark):
    left, right, l, r = frames(spark, 23, cases=12)
    r = r.withColumnRenamed("x", "y")
    times = instants(left, right)

    def pairs_at(t):
        out = Counter()
        for a, n in at(left, t).items():
            for b, m in at(right, t).items():
                if a[0] is not None and a[0] == b[0]:
                    out[(*a, b[1])] += n * m
        return out

    move = lambda df: [(*[v for c, v in zip(df.columns, x) if c not in ("vs", "ve")], x["vs"], x["ve"]) for x in df.collect()]
    same(move(seq_join(l, r, "k")), pairs_at, times)

    def outer(t):
        out = pairs_at(t)
        for a, n in anti_at(left, right, t).items():
            out[(*a, None)] += n
        return out

    same(move(seq_left_outer(l, r, "k")), outer, times)

    def full(t):
        out = outer(t)
        for b, n in anti_at(right, left, t).items():
            out[(b[0], None, b[1])] += n
        return out

    same(move(seq_full_outer(l, r, "k")), full, times)


def test_coalesce_and_elements(spark):
    left, _, l, _ = frames(spark, 24)
    out = collected(coalesce_periods(l).select(*l.columns))
    same(out, lambda t: {x: 1 for x in at(left, t)}, instants(left))
    for a in out:  # maximal: no other period of the value meets or overlaps
        assert not any(b != a and b[:2] == a[:2] and (a[3] is None or b[2] <= a[3]) and (b[3] is None or a[2] <= b[3]) for b in out)
    sets = {(r["k"], r["x"]): [tuple(p) for p in r["element"]] for r in period_set(l, ["k", "x"]).collect()}
    assert {(*k, *p) for k, ps in sets.items() for p in ps} == set(out)


def test_permutation_and_partitions(spark):
    left, right, l, r = frames(spark, 25)
    expected = sorted(map(str, collected(seq_anti(l, r, "k", "merge"))))
    for n in (1, 7):
        out = seq_anti(l.repartition(n), r.repartition(n, "vs"), "k", "merge")
        assert sorted(map(str, collected(out))) == expected


def test_empty_sides(spark):
    left, right, l, r = frames(spark, 26, cases=3)
    none = l.limit(0)
    assert sorted(map(str, collected(seq_anti(l, none, "k")))) == sorted(map(str, left))
    for s in STRATEGIES:
        assert collected(seq_anti(none, r, "k", s)) == []
    assert collected(seq_semi(l, none, "k")) == []
    assert collected(seq_difference_all(none, r)) == []
    assert snapshot_equal(seq_difference_all(l, none, form="rows"), l).isEmpty()


@pytest.mark.parametrize("strategy", STRATEGIES)
def test_null_attributes_are_equal_in_differences(spark, strategy):
    left, right, l, r = frames(spark, 30, nulls=0.4)
    times = instants(left, right)
    out = collected(seq_difference(l, r, distinct=False, strategy=strategy))
    same(out, lambda t: {x: n for x, n in at(left, t).items() if x not in at(right, t)}, times)
    same(collected(seq_difference(l, r, strategy=strategy)), lambda t: {x: 1 for x in at(left, t) if x not in at(right, t)}, times)


@pytest.mark.parametrize("strategy", STRATEGIES)
def test_coalescing_first_changes_no_instant(spark, strategy):
    left, right, l, r = frames(spark, 31)
    for side in ("right", "both"):
        out = collected(seq_anti(l, r, "k", strategy, pre_coalesce=side))
        count = (lambda n: 1) if side == "both" else (lambda n: n)
        same(out, lambda t, count=count: {x: count(n) for x, n in anti_at(left, right, t).items()}, instants(left, right))


def test_only_merge_leaves_the_right_side_unprojected(spark):
    _, _, l, r = frames(spark, 32, cases=2)
    with pytest.raises(ValueError):
        seq_anti(l, r, "k", "gap", project_right=False)


ODD = [(1, 0, None, 9), (1, 0, 5, 5), (1, 0, 9, 2), (1, 0, None, None), (1, 1, 2, 7), (None, 0, 9, 2), (2, 0, 3, None)]


@pytest.mark.parametrize("strategy", STRATEGIES)
def test_invalid_periods_emit_nothing(spark, strategy):
    right = [(1, 0, None, 4), (1, 0, 6, 3), (1, 0, 4, 5), (2, 0, 8, 8)]
    l, r = spark.createDataFrame(ODD, SCHEMA), spark.createDataFrame(right, SCHEMA)
    options = {"slices": 3} if strategy == "sliced" else {}
    assert sorted(map(str, collected(seq_anti(l, r, "k", strategy, **options)))) == sorted(map(str, [(1, 1, 2, 4), (1, 1, 5, 7), (2, 0, 3, None)]))


def test_invalid_periods_in_clips_and_range_joins(spark):
    l = spark.createDataFrame(ODD, SCHEMA)
    assert sorted(map(str, collected(clip(l, F.lit(1), F.lit(6))))) == sorted(map(str, [(1, 1, 2, 6), (2, 0, 3, 6)]))
    assert collected(clip(l, F.lit(6), F.lit(1))) == []
    r = spark.createDataFrame([(1, 0, 9, 1), (1, 0, 3, 4), (2, 0, None, 5), (2, 0, 4, 6)], SCHEMA)
    assert sorted(map(str, collected(planner.range_join(l, r, "k", 3)))) == sorted(map(str, [(1, 1, 3, 4), (2, 0, 4, 6)]))
    assert sorted(map(str, collected(seq_semi(l, r, "k")))) == sorted(map(str, [(1, 1, 3, 4), (2, 0, 4, 6)]))


def test_hot_values_are_sliced_by_default(spark, monkeypatch):
    monkeypatch.setattr(planner, "ROW_BYTES", 1)
    monkeypatch.setattr(planner.choose_for_skew, "__defaults__", (3, "gap"))
    left, right, l, r = frames(spark, 33, most=8)
    times = instants(left, right)
    assert planner.choose_for_skew(l, r, "k") == "sliced"
    out = seq_anti(l, r, "k")
    assert "__slice" in out._jdf.queryExecution().analyzed().toString()
    same(collected(out), lambda t: anti_at(left, right, t), times)
    out = collected(seq_difference_all(l, r, form="rows").select("k", "x", "vs", "ve"))
    same(out, lambda t: bag_at(left, right, t, "difference"), times)


def test_nested_anti_tests_pairs_within_blocks(spark):
    """No pair of a left row and a right row of another block is tested; keys meet across number types, nulls if asked."""
    l = spark.range(4000).selectExpr("if(id % 50 = 0, null, cast(id div 2 as int)) k", "id", "id % 7 vs", "id % 7 + 9 ve")
    r = spark.range(6000).selectExpr("if(id % 70 = 0, null, id div 3) k", "id % 11 vs", "id % 11 + 2 ve")
    for null_safe in (False, True):
        out = seq_anti(l, r, "k", "nested", null_safe=null_safe)
        assert "NestedLoop" not in out._jdf.queryExecution().executedPlan().toString()
        assert snapshot_equal(out, seq_anti(l, r, "k", "gap", null_safe=null_safe)).isEmpty()
        assert sorted(map(str, collected(out))) == sorted(map(str, collected(seq_anti(l, r, "k", "gap", null_safe=null_safe))))


def test_nested_semi_tests_pairs_within_blocks(spark):
    l = spark.range(4000).selectExpr("if(id % 50 = 0, null, cast(id div 2 as int)) k", "id", "id % 7 vs", "id % 7 + 9 ve")
    r = spark.range(6000).selectExpr("if(id % 70 = 0, null, id div 3) k", "id % 11 vs", "id % 11 + 2 ve")
    out = baselines.nested_semi(l, r, "k")
    assert "NestedLoop" not in out._jdf.queryExecution().executedPlan().toString()
    assert sorted(map(str, collected(out))) == sorted(map(str, collected(seq_semi(l, r, "k"))))
