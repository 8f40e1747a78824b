"""Registered queries against DuckDB on the smallest tables, value by value."""

import math
import os

import pytest

import __spark_entry__
from tsubset import oracles
from tsubset.operators.anti import seq_anti
from tsubset.operators.bag import seq_difference_all
from tsubset.operators.semi import seq_semi
from tsubset.plans import costs
from tsubset.plans.costs import pairs_examined
from tsubset.queries import QUERIES
from tsubset.sources.derive import w1, w2

SF = os.environ.get("TEST_SF_DIR", "/root/testdata/sf0.001")
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def duck():
    import duckdb

    c = duckdb.connect()
    for t in TABLES:
        p = f"{SF}/{t}.parquet"
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{p + '/*.parquet' if os.path.isdir(p) else p}')")
    return c


def plain(v):
    if v is None or (isinstance(v, float) and math.isnan(v)):
        return "null"
    return f"{v:.9g}" if isinstance(v, float) else str(v)


@pytest.mark.parametrize("name", sorted(oracles.ORACLES))
def test_query(spark, duck, name):
    df = QUERIES[name](spark, SF)
    rel = duck.execute(oracles.ORACLES[name])
    cols = [x[0] for x in rel.description]
    assert sorted(cols) == sorted(df.columns)
    expected = sorted(tuple(plain(v) for _, v in sorted(zip(cols, r))) for r in rel.fetchall())
    got = sorted(tuple(plain(v) for _, v in sorted(zip(df.columns, r))) for r in df.collect())
    assert got == expected


def test_every_query_has_sql_or_a_test_of_its_own():
    elsewhere = {"cost_table", "kernel_counters", "stream_semi_events", "stream_anti_events"}
    assert set(QUERIES) - set(oracles.ORACLES) == elsewhere


def test_entry(spark):
    df = __spark_entry__.entry(spark)
    assert df.columns == ["k", "id", "st", "vs", "ve"] and df.count() > 0
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


def test_streams_equal_batches(spark):
    from tsubset.queries import load

    e = load(spark, SF, "events").selectExpr("event_id", "user_id", "event_type", "unix_micros(cast(ts as timestamp)) t").collect()
    clicks = [r for r in e if r["event_type"] == "click"]
    buys = [r for r in e if r["event_type"] == "purchase"]
    h = 3_600_000_000
    semi = {c["event_id"] for c in clicks if any(b["user_id"] == c["user_id"] and 0 <= b["t"] - c["t"] <= 6 * h for b in buys)}
    assert {r["event_id"] for r in QUERIES["stream_semi_events"](spark, SF).collect()} == semi
    last = max(r["t"] for r in e)
    out = QUERIES["stream_anti_events"](spark, SF)
    out = out.selectExpr("id", "unix_micros(vs) vs", "unix_micros(ve) ve").collect()
    by = {}
    for r in out:
        by.setdefault(r["id"], []).append((r["vs"], r["ve"]))
    final = 0
    for c in clicks:
        if c["t"] + 12 * h > last - 25 * h:
            continue  # may still be waiting for the watermark
        final += 1
        at, want = c["t"], []
        for s in sorted(b["t"] for b in buys if b["user_id"] == c["user_id"]):
            if s >= c["t"] + 12 * h:
                break
            if s + 6 * h <= at:
                continue
            if at < s:
                want.append((at, s))
            at = max(at, s + 6 * h)
        if at < c["t"] + 12 * h:
            want.append((at, c["t"] + 12 * h))
        assert sorted(by.get(c["event_id"], [])) == want
    assert final > 10


def test_workloads_at_full_size(spark):
    """The published result sizes: 1,048,576 rows, and pairs of 16 and 1,024 a key."""
    one, two = w1(spark, 1), w2(spark, 1)
    assert seq_semi(*one, "k").count() == seq_anti(*one, "k").count() == seq_difference_all(*two).count() == 2**20
    assert [tuple(pairs_examined(*x, "k").first()) for x in (one, two)] == [(65_536, 2**20), (8_192, 2**23)]


@pytest.mark.parametrize("name", ["w1_anti", "w1_pairs", "w1_semi", "w2_diffall", "w2_pairs", "w6_fragments", "cost_table"])
def test_workloads_read_a_given_table(spark, name):
    files = QUERIES[name](spark, SF).inputFiles()
    assert files and all(f.startswith(f"file://{SF}/") for f in files)


def test_cost_table_counts_the_given_workloads(spark):
    rows = QUERIES["cost_table"](spark, SF).collect()
    assert len(rows) == 36 and len({(r["op"], r["variant"], r["memory_kb"]) for r in rows}) == 36
    for r in rows:
        name = {"semi": "w1_semi", "anti": "w1_anti", "difference_all": "w2_diffall"}[r["op"]]
        load = costs.Workload(r["l"], r["r"], QUERIES[name](spark, SF).count() if r["memory_kb"] == 512 else r["out_rows"], r["l"] / r["keys"], r["r"] / r["keys"], r["pairs"])
        report = costs.simulate(r["op"], r["variant"], r["memory_kb"] * 1024, load)
        assert r["seeks"] == report.counters.rand_io and abs(r["total_s"] - report.seconds()) < 0.001
        pairs = QUERIES["w2_pairs" if r["op"] == "difference_all" else "w1_pairs"](spark, SF).first() if r["memory_kb"] == 512 else r
        assert (r["keys"], r["pairs"]) == (pairs["keys"], pairs["pairs"])
