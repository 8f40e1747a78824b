"""Referential integrity, now and at every instant."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..model import SPEC, On, PeriodSpec, pairs
from .anti import seq_anti
from .coalesce import timeslice
from .nontemporal import anti


class IntegrityError(ValueError):
    """A child refers to a parent that is not there at some time."""


def fk_violations(child: DataFrame, parent: DataFrame, on: On) -> DataFrame:
    """Child rows whose (non-null) reference has no parent."""
    keys = [l for l, _ in pairs(on)]
    return anti(child.dropna(subset=keys), parent, on)


def current_fk_violations(child: DataFrame, parent: DataFrame, on: On, now: Column, spec: PeriodSpec = SPEC) -> DataFrame:
    """Violations among the rows that are valid now."""
    return fk_violations(timeslice(child, now, spec), timeslice(parent, now, spec), on)


def seq_fk_violations(child: DataFrame, parent: DataFrame, on: On, strategy: str = "auto", spec: PeriodSpec = SPEC) -> DataFrame:
    """Child rows restricted to the times at which their reference has no parent."""
    keys = [l for l, _ in pairs(on)]
    return seq_anti(child.dropna(subset=keys), parent, on, strategy, spec)


def assert_seq_fk(child: DataFrame, parent: DataFrame, on: On, spec: PeriodSpec = SPEC) -> None:
    """Raise at the first violation that is found."""
    found = seq_fk_violations(child, parent, on, spec=spec).limit(1).collect()
    if found:
        raise IntegrityError(f"no parent for {found[0].asDict()}")


def violations_cube(violations: DataFrame, columns: Sequence[str], how: str = "cube") -> DataFrame:
    """Counts of violations over the cube or rollup of some attributes."""
    grouped = violations.cube(*columns) if how == "cube" else violations.rollup(*columns)
    return grouped.agg(F.count(F.lit(1)).alias("violations"), *[F.grouping(c).alias(f"all_{c}") for c in columns])


def longest_violations(violations: DataFrame, by: Sequence[str], ties: Sequence[str], k: int = 1, spec: PeriodSpec = SPEC) -> DataFrame:
    """The ``k`` longest per group; rows are limited per task before they are shuffled."""
    length = F.col(spec.stop) - F.col(spec.start)
    order = Window.partitionBy(*by).orderBy(length.desc_nulls_first(), *ties)
    return violations.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def top_violations(violations: DataFrame, k: int, ties: Sequence[str], spec: PeriodSpec = SPEC) -> DataFrame:
    """The ``k`` longest of all."""
    return violations.orderBy((F.col(spec.stop) - F.col(spec.start)).desc_nulls_first(), *ties).limit(k)
