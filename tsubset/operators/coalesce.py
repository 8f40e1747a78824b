"""Temporal coalescing, temporal elements, coverage and point-wise comparison."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..model import SPEC, PeriodSpec, explicit, normalise, to_long


def coalesce_periods(df: DataFrame, by: Sequence[str] | None = None, spec: PeriodSpec = SPEC) -> DataFrame:
    """Merge periods of value-equivalent rows that meet or overlap: ``by`` columns and the period.

    One exchange by ``by``: the island sums and the final grouping reuse the windows' partitioning.
    """
    by = list(explicit(df, spec) if by is None else by)
    s, e = spec.columns
    rows = Window.partitionBy(*by).orderBy(s).rowsBetween(Window.unboundedPreceding, -1)
    # of equal starts only the first can open an island, so it sorts first here too
    upto = Window.partitionBy(*by).orderBy(s, F.col("__new").desc()).rowsBetween(Window.unboundedPreceding, 0)
    seen, opened = F.max(e).over(rows), F.max(F.col(e).isNull()).over(rows)
    fresh = opened.isNull() | (~opened & (F.col(s) > seen))
    marked = df.select(*by, s, e).withColumn("__new", F.when(fresh, 1).otherwise(0))
    islands = marked.withColumn("__island", F.sum("__new").over(upto))
    stop = F.when(~F.bool_or(F.col(e).isNull()), F.max(e))
    return islands.groupBy(*by, "__island").agg(F.min(s).alias(s), stop.alias(e)).drop("__island")


def coalesce_salted(df: DataFrame, by: Sequence[str], salts: int = 64, spec: PeriodSpec = SPEC) -> DataFrame:
    """Coalescing in two levels for few or hot groups: most redundancy goes before the groups meet."""
    first = coalesce_periods(df.withColumn("__salt", F.pmod(F.xxhash64(*spec.columns), F.lit(salts))), [*by, "__salt"], spec)
    return coalesce_periods(first, by, spec)


def gaps(df: DataFrame, by: Sequence[str], spec: PeriodSpec = SPEC) -> DataFrame:
    """``by`` columns and the complement ``g_vs, g_ve`` of each group; null is unbounded on its side.

    Every group has at least the gap before its first period.
    """
    s, e = spec.columns
    c = coalesce_periods(df, by, spec)
    w = Window.partitionBy(*by).orderBy(s)
    null = F.lit(None).cast(c.schema[s].dataType)
    first = F.when(F.lag(s).over(w).isNull(), F.struct(null.alias("g_vs"), F.col(s).alias("g_ve")))
    after = F.when(F.col(e).isNotNull(), F.struct(F.col(e).alias("g_vs"), F.lead(s).over(w).alias("g_ve")))
    return c.select(*by, F.array_compact(F.array(first, after)).alias("__g")).select(*by, F.inline("__g"))


def period_set(df: DataFrame, by: Sequence[str], spec: PeriodSpec = SPEC) -> DataFrame:
    """Temporal elements: one row per ``by`` with its disjoint periods in order."""
    c = coalesce_periods(df, by, spec)
    return c.groupBy(*by).agg(F.array_sort(F.collect_list(F.struct(*spec.columns))).alias("element"))


def timeslice(df: DataFrame, t: Column, spec: PeriodSpec = SPEC) -> DataFrame:
    """The snapshot at an instant, without the period; a filter that reaches the scan."""
    s, e = spec.columns
    return df.where((F.col(s) <= t) & (F.col(e).isNull() | (F.col(e) > t))).drop(s, e)


def clip(df: DataFrame, lo: Column, hi: Column, spec: PeriodSpec = SPEC) -> DataFrame:
    """Rows restricted to the period of interest [lo, hi); invalid periods, and an empty one of interest, give none."""
    s, e = spec.columns
    inside = normalise(df, spec).where((F.col(s) < hi) & (F.col(e).isNull() | (F.col(e) > lo)))
    return inside.where(lo < hi).withColumns({s: F.greatest(s, lo), e: F.least(e, hi)})


def coverage(df: DataFrame, by: Sequence[str] = (), spec: PeriodSpec = SPEC) -> DataFrame:
    """Granules covered (microseconds, days or integers) as a decimal, repeats counted; open ends do not count.

    Microseconds of some millions of rows are more than a long holds.
    """
    kind = df.schema[spec.start].dataType
    length = to_long(F.col(spec.stop), kind).cast("decimal(20,0)") - to_long(F.col(spec.start), kind).cast("decimal(20,0)")
    return df.groupBy(*by).agg(F.coalesce(F.sum(length), F.lit(0).cast("decimal(31,0)")).alias("covered"))


def multiplicity(df: DataFrame, by: Sequence[str] | None = None, spec: PeriodSpec = SPEC, weight: Column | None = None) -> DataFrame:
    """The unique per-instant form: maximal segments of constant count: ``by, vs, ve, mult``.

    ``weight`` replaces 1 as what a row counts; segments of weight 0 are left out.
    """
    by = list(explicit(df, spec) if by is None else by)
    s, e = spec.columns
    w = (F.lit(1) if weight is None else weight).cast("long")
    ends = F.array(F.struct(F.col(s).alias("t"), w.alias("d")), F.struct(F.col(e).alias("t"), (-w).alias("d")))
    events = df.select(*by, F.inline(ends)).where("t IS NOT NULL").repartition(*(F.col(c) for c in by)) if by else df.select(F.inline(ends)).where("t IS NOT NULL")
    sums = events.groupBy(*by, "t").agg(F.sum("d").alias("d")).where("d <> 0")
    order = Window.partitionBy(*by).orderBy("t")
    m = F.sum("d").over(order.rowsBetween(Window.unboundedPreceding, 0))
    return sums.select(*by, F.col("t").alias(s), F.lead("t").over(order).alias(e), m.alias("mult")).where("mult <> 0")


def snapshot_equal(a: DataFrame, b: DataFrame, spec: PeriodSpec = SPEC) -> DataFrame:
    """Segments where two relations differ in how often a row is valid; no rows mean equal at every instant."""
    both = a.withColumn("__w", F.lit(1)).unionByName(b.select(*a.columns).withColumn("__w", F.lit(-1)))
    return multiplicity(both, explicit(a, spec), spec, F.col("__w"))


def is_integral(df: DataFrame, spec: PeriodSpec = SPEC) -> bool:
    return isinstance(df.schema[spec.start].dataType, T.IntegralType)
