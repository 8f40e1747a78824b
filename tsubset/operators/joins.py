"""Outer, as-of and reducing joins over periods."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..model import SPEC, On, PeriodSpec, explicit, normalise, pairs
from .anti import seq_anti
from .coalesce import coalesce_periods
from .semi import cut_to, key_match, overlap, renamed_right, seq_join


def seq_left_outer(left: DataFrame, right: DataFrame, on: On, spec: PeriodSpec = SPEC) -> DataFrame:
    """Sequenced join, padded with nulls for the times at which a left row has no match."""
    both = seq_join(left, right, on, spec)
    alone = seq_anti(left, right, on, spec=spec)
    pad = [F.lit(None).cast(f.dataType).alias(f.name) for f in both.schema if f.name not in left.columns]
    return both.unionByName(alone.select(*left.columns, *pad))


def seq_full_outer(left: DataFrame, right: DataFrame, on: On, spec: PeriodSpec = SPEC) -> DataFrame:
    """Padded on both sides; join attributes of lone right rows stand under the left names."""
    out = seq_left_outer(left, right, on, spec)
    swapped = [(r, l) for l, r in pairs(on)]
    lone = seq_anti(right, left, swapped, spec=spec)
    of = {l: r for l, r in pairs(on)}
    taken = set(of.values())
    extra = [c for c in explicit(right, spec) if c not in taken]
    names = {(c if c not in left.columns else f"r_{c}"): c for c in extra}
    cols = []
    for f in out.schema:
        source = f.name if f.name in spec.columns else of.get(f.name) or names.get(f.name)
        cols.append((F.col(f"`{source}`") if source else F.lit(None).cast(f.dataType)).alias(f.name))
    return out.unionByName(lone.select(*cols))


def asof_join(left: DataFrame, right: DataFrame, on: On, left_time: str, right_time: str, direction: str = "backward") -> DataFrame:
    """For each left row the right row of its key that is nearest in time on one side, ties included.

    Union and one window: a single exchange by key, no pair is ever built.
    """
    taken = {r for _, r in pairs(on)} | {right_time}
    extra = [c for c in right.columns if c not in taken]
    keys = [f"__k{i}" for i in range(len(pairs(on)))]
    l = left.select("*", *[F.col(f"`{a}`").alias(k) for (a, _), k in zip(pairs(on), keys, strict=True)], F.col(left_time).alias("__t"), F.lit(1).alias("__side"))
    payload = F.struct(F.col(right_time).alias("__time"), *[F.col(f"`{c}`").alias(c) for c in extra])
    r = right.select(*[F.lit(None).cast(f.dataType).alias(f.name) for f in left.schema], *[F.col(f"`{b}`").alias(k) for (_, b), k in zip(pairs(on), keys, strict=True)], F.col(right_time).alias("__t"), F.lit(0).alias("__side"), payload.alias("__r"))
    both = l.withColumn("__r", F.lit(None).cast(r.schema["__r"].dataType)).unionByName(r)
    t = F.col("__t").asc() if direction == "backward" else F.col("__t").desc()
    order = Window.partitionBy(*keys).orderBy(t, "__side", *([F.col("__r.__time")] if extra else [])).rowsBetween(Window.unboundedPreceding, 0)
    met = both.withColumn("__m", F.last("__r", ignorenulls=True).over(order)).where("__side = 1")
    return met.select(*left.columns, F.col("__m.__time").alias(f"asof_{right_time}"), *[F.col(f"__m.{c}").alias(c if c not in left.columns else f"r_{c}") for c in extra])


def semijoin_reduce(big: DataFrame, small: DataFrame, on: On, spec: PeriodSpec = SPEC, max_rows: int = 1_000_000) -> DataFrame:
    """Rows of ``big`` that some row of ``small`` can meet, unchanged: what a remote side would have to send.

    Only the small side's coalesced key periods travel; they are broadcast if they number ``max_rows``
    or fewer, else joined by shuffle.
    """
    keys = [f"__k{i}" for i in range(len(pairs(on)))]
    r = coalesce_periods(renamed_right(normalise(small, spec), on, spec), keys, PeriodSpec("__rs", "__re"))
    r = F.broadcast(r) if r.limit(max_rows + 1).count() <= max_rows else r
    return big.join(r, key_match(big, on) & overlap(big, spec), "left_semi")


__all__ = ["asof_join", "cut_to", "semijoin_reduce", "seq_full_outer", "seq_left_outer"]
