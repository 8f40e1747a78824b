"""Aggregates at every instant, and over durations."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..model import SPEC, PeriodSpec, to_long
from .coalesce import multiplicity


def seq_count(df: DataFrame, by: Sequence[str], spec: PeriodSpec = SPEC) -> DataFrame:
    """``by, vs, ve, mult``: how many rows are valid, where any is."""
    return multiplicity(df, list(by), spec)


def seq_sum(df: DataFrame, by: Sequence[str], column: str, spec: PeriodSpec = SPEC) -> DataFrame:
    """``by, vs, ve, total, n``: sums as decimals, so that what is added can be taken away again."""
    x = F.col(column).cast("decimal(28,6)")
    ends = F.array(
        F.struct(F.col(spec.start).alias("t"), x.alias("d"), F.lit(1).alias("c")),
        F.struct(F.col(spec.stop).alias("t"), (-x).alias("d"), F.lit(-1).alias("c")),
    )
    events = df.where(F.col(column).isNotNull()).select(*by, F.inline(ends)).where("t IS NOT NULL")
    sums = events.repartition(*[F.col(f"`{c}`") for c in by]).groupBy(*by, "t").agg(F.sum("d").alias("d"), F.sum("c").alias("c")).where("d <> 0 OR c <> 0")
    order = Window.partitionBy(*by).orderBy("t")
    upto = order.rowsBetween(Window.unboundedPreceding, 0)
    return sums.select(*by, F.col("t").alias(spec.start), F.lead("t").over(order).alias(spec.stop), F.sum("d").over(upto).alias("total"), F.sum("c").over(upto).alias("n")).where("n > 0")


def _segments(df: DataFrame, by: Sequence[str], spec: PeriodSpec) -> DataFrame:
    """Elementary segments of each group."""
    points = df.select(*by, F.explode(F.array(*spec.columns)).alias("t")).where("t IS NOT NULL").distinct()
    order = Window.partitionBy(*by).orderBy("t")
    return points.select(*by, F.col("t").alias("__s"), F.lead("t").over(order).alias("__e"))


def seq_extreme(df: DataFrame, by: Sequence[str], column: str, largest: bool, spec: PeriodSpec = SPEC) -> DataFrame:
    """``by, vs, ve, value``: min or max of the valid rows; not a running sum, so segments meet rows."""
    seg = _segments(df, by, spec)
    r = df.select(*[F.col(c).alias(f"__g{i}") for i, c in enumerate(by)], F.col(spec.start).alias("__rs"), F.col(spec.stop).alias("__re"), F.col(column).alias("__x"))
    here = (F.col("__rs") <= F.col("__s")) & (F.col("__re").isNull() | (F.col("__s") < F.col("__re")))
    for i, c in enumerate(by):
        here = here & seg[c].eqNullSafe(F.col(f"__g{i}"))
    f = F.max if largest else F.min
    return seg.join(r, here).groupBy(*by, "__s", "__e").agg(f("__x").alias("value")).withColumnsRenamed({"__s": spec.start, "__e": spec.stop})


def seq_min(df: DataFrame, by: Sequence[str], column: str, spec: PeriodSpec = SPEC) -> DataFrame:
    return seq_extreme(df, by, column, False, spec)


def seq_max(df: DataFrame, by: Sequence[str], column: str, spec: PeriodSpec = SPEC) -> DataFrame:
    return seq_extreme(df, by, column, True, spec)


def time_avg(df: DataFrame, by: Sequence[str], column: str, spec: PeriodSpec = SPEC) -> DataFrame:
    """``by, value``: average weighted by duration; open ends are left out."""
    kind = df.schema[spec.start].dataType
    length = (to_long(F.col(spec.stop), kind) - to_long(F.col(spec.start), kind)).cast("double")
    return df.where(F.col(spec.stop).isNotNull()).groupBy(*by).agg((F.sum(F.col(column) * length) / F.sum(length)).alias("value"))
