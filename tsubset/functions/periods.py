"""Period predicates and arithmetic as column expressions; a null stop is an open end.

``least`` and ``greatest`` skip nulls, which is what an open end needs in an intersection.
"""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

Period = tuple[Column, Column]


def period(start: str | Column, stop: str | Column) -> Period:
    c = lambda x: F.col(x) if isinstance(x, str) else x
    return c(start), c(stop)


def before_stop(t: Column, stop: Column) -> Column:
    return stop.isNull() | (t < stop)


def p_overlaps(a: Period, b: Period) -> Column:
    return before_stop(a[0], b[1]) & before_stop(b[0], a[1])


def p_contains_instant(a: Period, t: Column) -> Column:
    return (a[0] <= t) & before_stop(t, a[1])


def p_contains(a: Period, b: Period) -> Column:
    return (a[0] <= b[0]) & (a[1].isNull() | F.coalesce(b[1] <= a[1], F.lit(False)))


def p_before(a: Period, b: Period) -> Column:
    return F.coalesce(a[1] <= b[0], F.lit(False))


def p_meets(a: Period, b: Period) -> Column:
    return F.coalesce(a[1] == b[0], F.lit(False))


def p_starts(a: Period, b: Period) -> Column:
    return (a[0] == b[0]) & p_contains(b, a)


def p_finishes(a: Period, b: Period) -> Column:
    return a[1].eqNullSafe(b[1]) & (b[0] <= a[0])


def p_equals(a: Period, b: Period) -> Column:
    return (a[0] == b[0]) & a[1].eqNullSafe(b[1])


def p_first(*times: Column) -> Column:
    """The earliest; nulls are open ends and lose."""
    return F.least(*times)


def p_last(*times: Column) -> Column:
    """The latest of starts; a null start is unbounded and loses."""
    return F.greatest(*times)


def p_intersect(a: Period, b: Period) -> Column:
    """Struct (vs, ve) of the common instants, null if there are none."""
    return F.when(p_overlaps(a, b), F.struct(F.greatest(a[0], b[0]).alias("vs"), F.least(a[1], b[1]).alias("ve")))


def p_minus(a: Period, b: Period) -> Column:
    """Array of the 0 to 2 periods of ``a`` that ``b`` does not cover."""
    early = F.struct(a[0].alias("vs"), F.least(a[1], b[0]).alias("ve"))
    late = F.struct(F.greatest(a[0], b[1]).alias("vs"), a[1].alias("ve"))
    whole = F.struct(a[0].alias("vs"), a[1].alias("ve"))
    both = F.array(F.when(a[0] < b[0], early), F.when(b[1].isNotNull() & before_stop(b[1], a[1]), late))
    return F.when(p_overlaps(a, b), F.array_compact(both)).otherwise(F.array(whole))


def p_duration(a: Period) -> Column:
    """Length; null for open ends."""
    return a[1] - a[0]


#: SQL forms of the predicates that statements use most.
SQL_FUNCTIONS = {
    "p_overlaps": ("a BIGINT, b BIGINT, c BIGINT, d BIGINT", "BOOLEAN", "(d IS NULL OR a < d) AND (b IS NULL OR c < b)"),
    "p_contains_instant": ("a BIGINT, b BIGINT, t BIGINT", "BOOLEAN", "a <= t AND (b IS NULL OR t < b)"),
    "p_meets": ("b BIGINT, c BIGINT", "BOOLEAN", "coalesce(b = c, false)"),
}


def register_sql(spark: SparkSession) -> None:
    """Temporary SQL functions over whole-number times."""
    for name, (args, out, body) in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {out} RETURN {body}")
