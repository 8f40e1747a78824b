"""Subset operators over valid and transaction time.

The transaction axis is cut into elementary segments per key; in each, the valid-time operator is an
ordinary sequenced one.  Results are merged along the transaction axis where neighbours are alike.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..model import PeriodSpec, normalise
from .anti import gap_anti
from .bag import DIFFERENCE, as_multiplicity, sweep
from .coalesce import coalesce_periods

VALID = PeriodSpec("vs", "ve")
TRANSACTION = PeriodSpec("ts", "te")


def _segments(left: DataFrame, right: DataFrame, keys: list[str], tx: PeriodSpec) -> DataFrame:
    ends = lambda d: d.select(*keys, F.explode(F.array(*tx.columns)).alias("__a"))
    points = ends(left).unionAll(ends(right)).where("__a IS NOT NULL").distinct()
    return points.withColumn("__b", F.lead("__a").over(Window.partitionBy(*keys).orderBy("__a")))


def _cut(df: DataFrame, segments: DataFrame, keys: list[str], tx: PeriodSpec) -> DataFrame:
    """A row for every elementary transaction segment inside its period."""
    s = segments.select(*[F.col(k).alias(f"__s{i}") for i, k in enumerate(keys)], "__a", "__b")
    inside = (F.col(tx.start) <= F.col("__a")) & (F.col(tx.stop).isNull() | (F.col("__a") < F.col(tx.stop)))
    for i, k in enumerate(keys):
        inside = inside & df[k].eqNullSafe(F.col(f"__s{i}"))
    return df.join(s, inside).drop(*[f"__s{i}" for i in range(len(keys))], *tx.columns)


def bi_anti(left: DataFrame, right: DataFrame, on: list[str], valid: PeriodSpec = VALID, tx: PeriodSpec = TRANSACTION) -> DataFrame:
    """Left rows without the (valid, transaction) points at which the right has their key; duplicates merge."""
    left, right = (normalise(normalise(d, valid), tx) for d in (left, right))
    rows = [c for c in left.columns if c not in (*valid.columns, *tx.columns)]
    seg = _segments(left, right, on, tx)
    l = _cut(left, seg, on, tx)
    r = _cut(right.select(*on, *valid.columns, *tx.columns), seg, on, tx)
    l = coalesce_periods(l, [*rows, "__a", "__b"], valid)
    out = gap_anti(l, r, [*on, "__a"], valid, null_safe=True)
    merged = coalesce_periods(out.withColumnsRenamed({"__a": tx.start, "__b": tx.stop}), [*rows, *valid.columns], tx)
    return merged.select(*left.columns)


def bi_difference(left: DataFrame, right: DataFrame, valid: PeriodSpec = VALID, tx: PeriodSpec = TRANSACTION) -> DataFrame:
    """EXCEPT at every point: ``bi_anti`` on all explicit attributes."""
    rows = [c for c in left.columns if c not in (*valid.columns, *tx.columns)]
    return bi_anti(left, right.select(*left.columns), rows, valid, tx)


def bi_difference_all(left: DataFrame, right: DataFrame, valid: PeriodSpec = VALID, tx: PeriodSpec = TRANSACTION) -> DataFrame:
    """max(a - b, 0) at every point: ``mult`` per rectangle, merged along transaction time."""
    left, right = (normalise(normalise(d, valid), tx) for d in (left, right.select(*left.columns)))
    rows = [c for c in left.columns if c not in (*valid.columns, *tx.columns)]
    seg = _segments(left, right, rows, tx)
    l, r = _cut(left, seg, rows, tx), _cut(right, seg, rows, tx)
    changes = sweep(l, r.select(*l.columns), DIFFERENCE, valid)
    m = as_multiplicity(changes, [*rows, "__a", "__b"], valid).withColumnsRenamed({"__a": tx.start, "__b": tx.stop})
    return coalesce_periods(m, [*rows, *valid.columns, "mult"], tx)
