"""Worked tables, bounds, null and period policies, plans, statements and measures."""

import pytest
from pyspark.sql import functions as F

from tsubset.functions import udx
from tsubset.functions.periods import p_before, p_contains, p_equals, p_finishes, p_intersect, p_meets, p_minus, p_overlaps, p_starts, period, register_sql
from tsubset.model import PeriodSpec, normalise
from tsubset.operators import nontemporal as nt
from tsubset.operators.aggregates import seq_count, seq_max, seq_min, seq_sum, time_avg
from tsubset.operators.anti import postprocess_anti, seq_anti
from tsubset.operators.bag import seq_difference_all, seq_intersection_all
from tsubset.operators.bitemporal import bi_difference, bi_difference_all
from tsubset.operators.coalesce import clip, coverage, timeslice
from tsubset.operators.integrity import IntegrityError, assert_seq_fk, seq_fk_violations
from tsubset.operators.joins import asof_join, semijoin_reduce
from tsubset.operators.semi import seq_join, seq_semi
from tsubset.operators.setops import seq_difference
from tsubset.plans import costs, statements
from tsubset.plans.kernels import kernel_stats
from tsubset.plans.planner import choose_for_skew
from tsubset.sources.derive import fragmenting, w1, w2
from tsubset.sources.io import inline, read_periods, write_ordered, write_periods

#: The rows of two worked tables, and of the tables in the tests of difference-all below.
HERD = [(78453, 0, 40), (12413, 12, 43), (78453, 52, None), (97234, 12, 24)]
STALL = [(78453, 1, 0, 36), (78453, 3, 36, 40), (12413, 1, 12, 42), (78453, 1, 50, 56), (78453, 2, 56, None)]


@pytest.fixture(scope="module")
def herd(spark):
    return inline(spark, HERD, "tag int, vs int, ve int")


@pytest.fixture(scope="module")
def stall(spark):
    return inline(spark, STALL, "tag int, pen int, vs int, ve int")


def rows(df):
    return sorted((tuple(r) for r in df.collect()), key=str)


def test_worked_semi_and_join(herd, stall):
    semi = [(78453, 0, 36), (78453, 36, 40), (12413, 12, 42), (78453, 52, 56), (78453, 56, None)]
    assert rows(seq_semi(herd, stall, "tag")) == sorted(semi, key=str)
    assert rows(seq_semi(herd, stall, "tag", "snapshot")) == sorted([(78453, 0, 40), (12413, 12, 42), (78453, 52, None)], key=str)
    joined = rows(seq_join(herd, stall, "tag").select("tag", "pen", "vs", "ve"))
    assert joined == sorted([(t, p, s, e) for (t, s, e), p in zip(semi, (1, 3, 1, 1, 2))], key=str)


@pytest.mark.parametrize("strategy", ["gap", "merge", "fold", "postprocess", "sql", "cases", "sliced"])
def test_worked_anti(herd, stall, strategy):
    assert rows(seq_anti(stall.select("tag", "vs", "ve"), herd, "tag", strategy)) == [(78453, 50, 52)]
    assert rows(seq_anti(herd, stall, "tag", strategy)) == [(12413, 42, 43), (97234, 12, 24)]


def test_worked_difference_all(spark):
    l = inline(spark, [(1, 0, 36), (1, 12, 42), (1, 50, 56)], "pen int, vs int, ve int")
    r = inline(spark, [(1, 17, 29), (1, 24, 52)], "pen int, vs int, ve int")
    expected = [(1, 0, 12, 1), (1, 12, 17, 2), (1, 17, 24, 1), (1, 29, 36, 1), (1, 52, 56, 1)]
    assert rows(seq_difference_all(l, r, form="multiplicity")) == expected
    assert rows(seq_difference_all(l, r, "merge", "multiplicity")) == expected
    assert rows(seq_difference_all(l, r, "merge", "merge_order")) == sorted([(1, 52, 56), (1, 12, 17), (1, 0, 24), (1, 29, 36)], key=str)


def test_ten_segments(spark):
    l = inline(spark, [(1, 0, 7), (1, 1, 10)], "v int, vs int, ve int")
    r = inline(spark, [(1, 2, 4), (1, 2, 5), (1, 3, 6), (1, 8, 9)], "v int, vs int, ve int")
    m = seq_difference_all(l, r, form="multiplicity").collect()
    assert [sum(x["mult"] for x in m if x["vs"] <= t < x["ve"]) for t in range(10)] == [1, 2, 0, 0, 0, 1, 2, 1, 0, 1]


def test_five_and_three(spark):
    l, r = spark.createDataFrame([(7,)] * 5, "v int"), spark.createDataFrame([(7,)] * 3, "v int")
    assert nt.difference_all(l, r).count() == 2 and nt.intersection_all(l, r).count() == nt.intersection_all(l, r, "two_differences").count() == 3
    p = lambda d: d.select("v", F.lit(1).alias("vs"), F.lit(9).alias("ve"))
    assert seq_difference_all(p(l), p(r), form="rows").count() == 2 and seq_intersection_all(p(l), p(r), form="rows").count() == 3


@pytest.mark.parametrize("n", [3, 8])
def test_worst_case_of_anti(spark, n):
    l = inline(spark, [(1, 0, 1000)] * n, "k int, vs int, ve int")
    r = inline(spark, [(1, 10 * i + 5, 10 * i + 7) for i in range(n)], "k int, vs int, ve int")
    assert seq_anti(l, r, "k").count() == seq_anti(l, r, "k", "merge").count() == n * n + n
    assert seq_difference_all(l, r, form="rows").count() <= 2 * n


def test_pairwise_pieces_need_their_repair(spark):
    l = inline(spark, [(1, 0, 10)], "k int, vs int, ve int")
    r = inline(spark, [(1, 2, 4), (1, 6, 8)], "k int, vs int, ve int")
    assert rows(postprocess_anti(l, r, "k")) == [(1, 0, 2), (1, 4, 6), (1, 8, 10)]
    assert rows(postprocess_anti(l, r, "k", repair=False)) != rows(postprocess_anti(l, r, "k"))


def test_period_policy(spark):
    df = inline(spark, [(1, 3, 3), (1, 5, 4), (1, None, 4), (1, 1, 2), (1, 1, None)], "k int, vs int, ve int")
    assert rows(normalise(df)) == [(1, 1, 2), (1, 1, None)]
    assert normalise(df, on_invalid="quarantine").where("invalid").count() == 3
    with pytest.raises(Exception, match="invalid period"):
        normalise(df, on_invalid="fail").collect()
    with pytest.raises(ValueError):
        normalise(df, on_invalid="guess")


def test_types(spark):
    df = spark.sql("select 1 k, date'2024-01-01' vs, date'2024-02-01' ve")
    r = spark.sql("select 1 k, date'2024-01-10' vs, date'2024-01-11' ve")
    for s in ("gap", "merge", "sliced"):
        assert [str(x) for x in rows(seq_anti(df, r, "k", s))[0][1:]] == ["2024-01-01", "2024-01-10"]
    ts = spark.sql("select array(1, 2) k, map('a', 1) m, timestamp'2024-01-01 00:00:00.000001' vs, cast(null as timestamp) ve")
    tr = spark.sql("select array(1, 2) k, map('a', 1) m, timestamp'2024-01-01 00:00:00.000003' vs, timestamp'2024-01-01 00:00:00.000004' ve")
    assert seq_difference(ts, tr).count() == 2
    with pytest.raises(ValueError):
        seq_difference_all(df, r.drop("k"))
    with pytest.raises(ValueError):
        seq_difference_all(df, ts.drop("m"))


def exchanges(df):
    spark = df.sparkSession
    keep = {k: spark.conf.get(k) for k in ("spark.sql.adaptive.enabled", "spark.sql.autoBroadcastJoinThreshold")}
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        text = df.select("*")._jdf.queryExecution().executedPlan().toString()
    finally:
        for k, v in keep.items():
            spark.conf.set(k, v)
    return sum("Exchange hashpartitioning" in x for x in text.splitlines()), text


def test_plans(spark, tmp_path):
    l, r = fragmenting(spark, 50, 4)
    n, text = exchanges(seq_anti(l, r, "k", "gap"))
    assert n == 2 and text.count("SortMergeJoin") == 1 and "NestedLoop" not in text
    n, text = exchanges(seq_difference_all(l, r, form="multiplicity"))
    assert n == 1
    n, _ = exchanges(seq_difference_all(l, r))
    assert n == 1
    n, text = exchanges(seq_anti(l, r, "k", "merge"))
    assert n == 1
    write_periods(l, str(tmp_path / "p"))
    plan = timeslice(spark.read.parquet(str(tmp_path / "p")), F.lit(5))._jdf.queryExecution().executedPlan().toString()
    assert "LessThanOrEqual(vs,5)" in plan


def test_workloads(spark):
    l, r = w1(spark, 1024)
    assert (l.count(), r.count()) == (64, 1024)
    assert seq_semi(l, r, "k").count() == seq_anti(l, r, "k").count() == 1024
    l, r = w2(spark, 1024)
    out = seq_difference_all(l, r, form="rows")
    assert out.count() == 128 * 8 and seq_difference_all(l, r, "merge", "merge_order").count() <= 64 + 1024
    lengths = [x["n"] for x in out.select((F.col("ve") - F.col("vs")).alias("n")).collect()]
    assert min(lengths) == 4


def test_costs(spark):
    assert costs.io_floor(65_536, 2**20, 2**20) == 68_608
    assert costs.merge_pairs("anti", costs.SEMI_ANTI) == 1_048_576 and costs.merge_pairs("difference_all", costs.BAG) == 8_388_608
    for (variant, op), ends in costs.PUBLISHED.items():
        for seeks, seconds, _ in ends:
            assert abs(seeks * 0.01 - seconds) < 0.06
        totals = [costs.simulate(op, variant, m).seconds() for m in costs.MEMORIES]
        assert totals == sorted(totals, reverse=True)
        if variant == "grace":
            low, high = costs.simulate(op, variant, costs.MEMORIES[0]), costs.simulate(op, variant, costs.MEMORIES[-1])
            assert abs(low.counters.rand_io / ends[0][0] - 1) < 0.02 and high.counters.rand_io == ends[1][0]
            if op != "difference_all":
                assert abs(low.split()[1] / ends[0][2] - 1) < 0.05
    for m in costs.MEMORIES:
        bag, semi = costs.simulate("difference_all", "grace", m), costs.simulate("semi", "grace", m)
        assert bag.merge_cpu() > 2 * semi.merge_cpu()
        assert bag.seconds() / semi.seconds() < 1.12
    assert costs.cost_table(spark).count() == 36


def test_measures(spark):
    l, r = fragmenting(spark, 20, 8)
    assert costs.pairs_examined(l, r, "k").first().asDict() == {"keys": 20, "pairs": 160}
    f = costs.fragmentation(l, r, seq_anti(l, r, "k")).first()
    assert (f["l"], f["r"], f["out_rows"]) == (20, 160, 160) and f["out_rows"] <= f["bound_product"]
    s = kernel_stats(l, r, "k").agg(F.sum("pairs"), F.max("peak_right"), F.sum("rows_out")).first()
    assert tuple(s) == (160, 8, 160)
    both = coverage(seq_semi(l, r, "k", "snapshot")).first()[0] + coverage(seq_anti(l, r, "k")).first()[0]
    assert both == coverage(l).first()[0]
    assert choose_for_skew(l, r, "k", hot_rows=4) == "sliced" and choose_for_skew(l, r, "k") == "gap"


def test_predicates(spark):
    df = inline(spark, [(0, 5, 3, 8), (0, 3, 3, 8), (3, 5, 3, 8), (5, 8, 3, 8), (4, 5, 3, 8), (0, None, 3, 8), (3, 8, 3, 8), (9, None, 3, None)], "a int, b int, c int, d int")
    a, b = period("a", "b"), period("c", "d")
    got = df.select(p_overlaps(a, b), p_before(a, b), p_meets(a, b), p_starts(a, b), p_finishes(a, b), p_contains(b, a), p_equals(a, b), p_intersect(a, b), p_minus(a, b)).collect()
    assert [r[0] for r in got] == [True, False, True, True, True, True, True, True]
    assert [r[1] for r in got] == [r[2] for r in got] == [False, True] + [False] * 6
    assert [r[3] for r in got] == [False, False, True, False, False, False, True, False]
    assert [r[4] for r in got] == [False, False, False, True, False, False, True, True]
    assert [r[5] for r in got] == [False, False, True, True, True, False, True, True]
    assert [r[6] for r in got] == [False] * 6 + [True, False]
    assert [r[7] and tuple(r[7]) for r in got] == [(3, 5), None, (3, 5), (5, 8), (4, 5), (3, 8), (3, 8), (9, None)]
    assert [[tuple(p) for p in r[8]] for r in got] == [[(0, 3)], [(0, 3)], [], [], [], [(0, 3), (8, None)], [], []]
    register_sql(spark)
    assert spark.sql("select p_overlaps(0, 5, 3, 8), p_meets(3, 3), p_contains_instant(0, null, 7)").first() == (True, True, True)


def test_user_defined(spark):
    udx.register(spark)
    df = inline(spark, [(0, 10, 3, 5), (0, 10, 20, 30), (4, 5, 0, 9)], "a long, b long, c long, d long")
    native = df.select(p_minus(period("a", "b"), period("c", "d")))
    assert [[tuple(p) for p in r[0]] for r in native.collect()] == [[tuple(p) for p in r[0]] for r in df.select(udx.minus_arrow("a", "b", "c", "d")).collect()]
    spans = inline(spark, [(1, 0, 4), (1, 2, 6), (1, 8, 9)], "k long, vs long, ve long")
    assert spans.groupBy("k").agg(udx.covered("vs", "ve").alias("n")).first()["n"] == 7
    inline(spark, [(1, 0, 2, 4), (1, 1, 0, 10), (2, 1, 0, 3)], "k long, side int, vs long, ve long").createOrReplaceTempView("tagged")
    out = spark.sql("select * from sequenced_anti(table(tagged) partition by k order by (side, vs))")
    assert rows(out) == [(1, 0, 2), (1, 4, 10), (2, 0, 3)]


def test_statements(spark, herd, stall):
    herd.createOrReplaceTempView("herd")
    stall.createOrReplaceTempView("stall")
    run = lambda t: rows(statements.statement(spark, t))
    assert run("SEQUENCED (select tag, vs, ve from stall) ANTI JOIN herd ON tag PERIOD (vs, ve)") == [(78453, 50, 52)]
    assert run("CURRENT '53' herd SEMI JOIN stall ON tag PERIOD (vs, ve)") == [(78453,)]
    assert run("NONSEQUENCED herd ANTI JOIN stall ON tag PERIOD (vs, ve)") == [(97234, 12, 24)]
    assert len(run("SEQUENCED herd UNION herd PERIOD (vs, ve)")) == 4
    assert run("SEQUENCED herd EXCEPT ALL herd PERIOD (vs, ve)") == []
    assert len(run("SEQUENCED herd INTERSECT ALL herd PERIOD (vs, ve)")) == 4
    for bad in ("SEQUENCED herd ANTI JOIN stall PERIOD (vs, ve)", "herd EXCEPT stall", "SEQUENCED herd MINUS stall PERIOD (vs, ve)"):
        with pytest.raises(ValueError):
            statements.parse(bad)


def test_integrity(spark, herd, stall):
    assert rows(seq_fk_violations(stall, herd, "tag")) == [(78453, 1, 50, 52)]
    with pytest.raises(IntegrityError):
        assert_seq_fk(stall, herd, "tag")
    assert_seq_fk(stall, herd.unionByName(inline(spark, [(78453, 40, 60)], "tag int, vs int, ve int")), "tag")


def test_aggregates(spark):
    df = inline(spark, [(1, 5.0, 0, 4), (1, 2.0, 2, 6), (1, 9.0, 8, 9), (2, 1.0, 0, 2)], "k int, x double, vs int, ve int")
    assert rows(seq_count(df, ["k"])) == [(1, 0, 2, 1), (1, 2, 4, 2), (1, 4, 6, 1), (1, 8, 9, 1), (2, 0, 2, 1)]
    assert [(r["vs"], float(r["total"])) for r in seq_sum(df, ["k"], "x").where("k = 1").orderBy("vs").collect()] == [(0, 5), (2, 7), (4, 2), (8, 9)]
    assert [(r["vs"], r["value"]) for r in seq_max(df, ["k"], "x").where("k = 1").orderBy("vs").collect()] == [(0, 5), (2, 5), (4, 2), (8, 9)]
    assert [(r["vs"], r["value"]) for r in seq_min(df, ["k"], "x").where("k = 1").orderBy("vs").collect()] == [(0, 5), (2, 2), (4, 2), (8, 9)]
    assert time_avg(df, ["k"], "x").where("k = 1").first()["value"] == pytest.approx((20 + 8 + 9) / 9)


def test_asof_and_reduction(spark):
    l = inline(spark, [(1, 5), (1, 1), (2, 7)], "k int, t int")
    r = inline(spark, [(1, 5, 50), (1, 3, 30), (2, 9, 90)], "k int, t int, v int")
    assert rows(asof_join(l, r, "k", "t", "t").select("k", "t", "v")) == sorted([(1, 5, 50), (1, 1, None), (2, 7, None)], key=str)
    assert rows(asof_join(l, r, "k", "t", "t", "forward").select("k", "t", "v")) == sorted([(1, 5, 50), (1, 1, 30), (2, 7, 90)], key=str)
    a, b = fragmenting(spark, 10, 2)
    assert semijoin_reduce(b, a.where("k < 3"), "k").count() == 6


def test_clip(spark, herd):
    assert rows(clip(herd, F.lit(20), F.lit(54))) == sorted([(78453, 20, 40), (12413, 20, 43), (78453, 52, 54), (97234, 20, 24)], key=str)


def test_bitemporal_cells(spark):
    import random

    g = random.Random(3)
    rect = lambda: (g.randrange(2), *(x for s in (g.randrange(8), g.randrange(8)) for x in (s, g.randrange(s + 1, 10))))
    left, right = [rect() for _ in range(25)], [rect() for _ in range(12)]
    schema = "k int, vs int, ve int, ts int, te int"
    l, r = spark.createDataFrame(left, schema), spark.createDataFrame(right, schema)
    hold = lambda rs, k, v, t: sum(x[0] == k and x[1] <= v < x[2] and x[3] <= t < x[4] for x in rs)
    once, bag = [tuple(x) for x in bi_difference(l, r).collect()], bi_difference_all(l, r).collect()
    for k in range(2):
        for v in range(10):
            for t in range(10):
                a, b = hold(left, k, v, t), hold(right, k, v, t)
                assert hold(once, k, v, t) == (a > 0 and b == 0)
                assert sum(x["mult"] for x in bag if x["k"] == k and x["vs"] <= v < x["ve"] and x["ts"] <= t < x["te"]) == max(a - b, 0)


def test_round_trips(spark, herd, tmp_path):
    for fmt in ("parquet", "orc", "json", "csv"):
        write_periods(herd, str(tmp_path / fmt), fmt)
        assert rows(read_periods(spark, str(tmp_path / fmt), fmt, schema="tag int, vs int, ve int")) == rows(herd)
    with pytest.raises(ValueError):
        read_periods(spark, str(tmp_path / "csv"), "csv")
    stays = spark.sql("select 1 k, timestamp_ntz'2024-01-05' vs, timestamp_ntz'2024-02-05' ve union all select 2, timestamp_ntz'2024-03-05', null")
    write_periods(stays, str(tmp_path / "m"), by_month=True)
    assert (tmp_path / "m" / "vs_month=2024-01").exists()
    assert rows(read_periods(spark, str(tmp_path / "m")).drop("vs_month")) == rows(stays)


def test_bucketed_sink_needs_no_exchange(spark):
    l, r = fragmenting(spark, 40, 2)
    try:
        write_ordered(l, "t_left", "k", 4)
        write_ordered(r, "t_right", "k", 4)
        n, _ = exchanges(seq_anti(spark.table("t_left"), spark.table("t_right"), "k", "gap"))
        assert n == 0
    finally:
        spark.sql("drop table if exists t_left")
        spark.sql("drop table if exists t_right")


def test_other_period_names(spark):
    p = PeriodSpec("a", "b")
    l = inline(spark, [(1, 0, 9)], "k int, a int, b int")
    assert rows(seq_anti(l, l.select("k", F.lit(3).alias("a"), F.lit(5).alias("b")), "k", "merge", p)) == [(1, 0, 3), (1, 5, 9)]


def test_coverage_beyond_a_long(spark):
    from tsubset.queries import long_if_fits

    rows = spark.createDataFrame([(0, 2**62), (0, 2**62), (-(2**62), 2**62)], "vs long, ve long")
    total = coverage(rows)
    assert total.first()[0] == 2**64 and long_if_fits(total, "covered").first()[0] == 2**64
    few = long_if_fits(coverage(rows.limit(1)), "covered")
    assert few.first()[0] == 2**62 and few.schema["covered"].dataType.simpleString() == "bigint"
    assert coverage(rows.limit(0)).first()[0] == 0
