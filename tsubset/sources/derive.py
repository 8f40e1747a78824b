"""Relations derived from the given tables, and the synthetic workloads."""

from __future__ import annotations

import re
from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .io import load

#: Table and SQL body of each derived relation; ``$d(x)`` is an interval of x days, ``$us(x)`` a time in microseconds.
BODIES = {
    "cust_stay": ("orders", "select o_custkey k, o_orderkey id, o_orderstatus st, o_orderdate vs, o_orderdate + $d(30 + o_orderkey % 60) ve from orders"),
    "supp_ship": ("lineitem", "select l_suppkey k, l_returnflag rf, l_linestatus ls, l_shipdate vs, l_shipdate + $d(l_quantity) ve from lineitem"),
    "user_state": ("events", "select user_id k, event_id id, event_type et, ts vs, lead(ts) over (partition by user_id order by ts, event_id) ve from events"),
    "user_buy": ("events", "select user_id k, event_id id, ts vs, ts + interval '6' hour ve from events where event_type = 'purchase'"),
    "hot_events": ("events", "select event_type k, event_id id, ts vs, ts + interval '1' hour ve from events"),
    "turns": ("conversations", "select conv_id k, role, turn vs, turn + 2 ve from conversations"),
    # unique keys and their lives; the first halves of the slots between a key's times
    "life": ("orders", "select o_custkey k, count(*) x, min($us(o_orderdate)) vs, max($us(o_orderdate)) + 86400000000 ve from orders group by o_custkey"),
    "slot": (
        "orders",
        "select * from (select k, vs, vs + (nxt - vs) div 2 ve from (select o_custkey k, $us(o_orderdate) vs, "
        "coalesce(lead($us(o_orderdate)) over (partition by o_custkey order by o_orderdate), $us(o_orderdate) + 86400000000) nxt from orders) s) p where vs < ve",
    ),
    # copies of a key's life, and several sets of such halves
    "copies": (
        "lineitem",
        "select k, cast(0 as bigint) x, vs, ve from (select l_partkey k, l_linenumber n, min($us(l_shipdate)) over (partition by l_partkey) vs, "
        "max($us(l_shipdate)) over (partition by l_partkey) + 86400000000 ve from lineitem) s where n = 1 and vs < ve",
    ),
    "sets": (
        "lineitem",
        "select * from (select k, cast(0 as bigint) x, vs, vs + (nxt - vs) div 2 ve from (select l_partkey k, l_linenumber n, $us(l_shipdate) vs, "
        "coalesce(lead($us(l_shipdate)) over (partition by l_partkey, l_linenumber order by l_shipdate), "
        "max($us(l_shipdate)) over (partition by l_partkey) + 86400000000) nxt from lineitem) s where n > 1) p where vs < ve",
    ),
    "supp_life": ("lineitem", "select l_suppkey k, min($us(l_shipdate)) vs, max($us(l_shipdate)) + 86400000000 ve from lineitem group by l_suppkey"),
    "tenure": ("orders", "select o_custkey k, min(o_orderdate) vs, min(o_orderdate) + $d(1460) ve from orders group by o_custkey"),
}


def _days(sql: str, dialect: str) -> str:
    """Replace ``$d(...)``, parentheses included."""
    out = ""
    while "$d(" in sql:
        head, tail = sql.split("$d(", 1)
        depth, i = 1, 0
        while depth:
            depth += {"(": 1, ")": -1}.get(tail[i], 0)
            i += 1
        inner = tail[: i - 1]
        out += head + (f"make_dt_interval(cast({inner} as int))" if dialect == "spark" else f"to_days(cast({inner} as integer))")
        sql = tail[i:]
    us = r"timestampdiff(MICROSECOND, timestamp_ntz'1970-01-01 00:00:00', cast(\1 as timestamp_ntz))" if dialect == "spark" else r"epoch_us(\1)"
    out = re.sub(r"\$us\((\w+)\)", us, out + sql)
    return out if dialect == "spark" else out.replace(" div ", " // ")


def derive(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    table, body = BODIES[name]
    source = load(spark, sf_dir, table)
    return spark.sql(_days(body, "spark").replace(f"from {table}", "from {t}"), t=source)


def duck(name: str) -> str:
    """The same relation as SQL for DuckDB."""
    return _days(BODIES[name][1], "duckdb")


def w1(spark: SparkSession, scale: int = 64) -> tuple[DataFrame, DataFrame]:
    """Unique left keys of lifespan 950; 16 right periods per key in the first halves of 16 slots; random order.

    65,536 left and 1,048,576 right rows at scale 1.
    """
    n = 65_536 // scale
    left = spark.range(n).select(F.col("id").alias("k"), (F.col("id") * 7 % 1000).alias("x"), F.lit(0).cast("long").alias("vs"), F.lit(950).cast("long").alias("ve"))
    slots = spark.range(n * 16).select(F.expr("id div 16").alias("k"), F.col("id").alias("x"), F.expr("950 * (id % 16) div 16").alias("vs"), F.expr("950 * (id % 16) div 16 + (950 * (id % 16 + 1) div 16 - 950 * (id % 16) div 16) div 2").alias("ve"))
    return left.orderBy(F.xxhash64("k", F.lit(1))), slots.orderBy(F.xxhash64("x", F.lit(2)))


def w2(spark: SparkSession, scale: int = 64) -> tuple[DataFrame, DataFrame]:
    """Eight left copies per key of lifespan 996; eight sets of 16 right periods, period 64 and width 32, shifted by 4."""
    n = 8192 // scale
    left = spark.range(n * 8).select(F.expr("id div 8").alias("k"), F.lit(0).cast("long").alias("x"), F.lit(0).cast("long").alias("vs"), F.lit(996).cast("long").alias("ve"))
    start = "64 * (id % 16) + 4 * ((id div 16) % 8)"
    right = spark.range(n * 128).select(F.expr("id div 128").alias("k"), F.lit(0).cast("long").alias("x"), F.expr(start).alias("vs"), F.expr(f"least({start} + 32, 996)").alias("ve")).where("vs < ve")
    return left, right


def fragmented(lives: DataFrame, counts: Sequence[int]) -> tuple[DataFrame, DataFrame]:
    """Every life (whole numbers) once per count, and as many right rows evenly inside it, each over half its step."""
    left = lives.select(F.explode(F.lit(list(counts)).cast("array<bigint>")).alias("pieces"), "k", "vs", "ve")
    step = F.expr("(ve - vs) div pieces")
    right = left.withColumn("s", step).withColumn("i", F.explode(F.expr("sequence(0L, pieces - 1)")))
    return left, right.select("pieces", "k", F.expr("vs + i * s").alias("vs"), F.expr("vs + i * s + greatest(1L, s div 2)").alias("ve"))


def fragmenting(spark: SparkSession, keys: int, pieces: int, lifespan: int = 4096) -> tuple[DataFrame, DataFrame]:
    """One left row per key and ``pieces`` right rows evenly inside it."""
    left = spark.range(keys).select(F.col("id").alias("k"), F.lit(0).cast("long").alias("vs"), F.lit(lifespan).cast("long").alias("ve"))
    step = lifespan // pieces
    right = spark.range(keys * pieces).select(F.expr(f"id div {pieces}").alias("k"), F.expr(f"(id % {pieces}) * {step}").alias("vs"), F.expr(f"(id % {pieces}) * {step} + {max(1, step // 2)}").alias("ve"))
    return left, right
