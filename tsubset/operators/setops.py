"""Sequenced set operators, projection and selection, and the identities between them."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame

from ..model import SPEC, PeriodSpec, explicit, normal_maps, normalise, restore_maps, same_shape
from .anti import seq_anti
from .coalesce import coalesce_periods
from .semi import seq_semi


def seq_difference(left: DataFrame, right: DataFrame, distinct: bool = True, strategy: str = "auto", spec: PeriodSpec = SPEC) -> DataFrame:
    """EXCEPT at every instant: an anti-semi-join on all explicit attributes, nulls equal.

    ``distinct`` merges the left's duplicates first, as EXCEPT does; without it the identity with the
    anti-semi-join is kept to the letter, duplicates and all.
    """
    l, r = normal_maps(left), normal_maps(same_shape(left, right, spec))
    l = coalesce_periods(normalise(l, spec), None, spec).select(*left.columns) if distinct else l
    return restore_maps(seq_anti(l, r, explicit(left, spec), strategy, spec, null_safe=True), left)


def seq_intersection(left: DataFrame, right: DataFrame, distinct: bool = True, spec: PeriodSpec = SPEC) -> DataFrame:
    """INTERSECT at every instant: a semi-join on all explicit attributes, nulls equal."""
    l, r = normal_maps(left), normal_maps(same_shape(left, right, spec))
    l = coalesce_periods(normalise(l, spec), None, spec).select(*left.columns) if distinct else l
    mode = "snapshot" if distinct else "per_match"
    return restore_maps(seq_semi(l, r, explicit(left, spec), mode, spec, null_safe=True), left)


def seq_union_all(left: DataFrame, right: DataFrame, spec: PeriodSpec = SPEC) -> DataFrame:
    return left.unionAll(same_shape(left, right, spec))


def seq_union(left: DataFrame, right: DataFrame, spec: PeriodSpec = SPEC) -> DataFrame:
    """UNION at every instant: concatenation, coalesced."""
    return coalesce_periods(normalise(seq_union_all(left, right, spec), spec), None, spec).select(*left.columns)


def seq_select(df: DataFrame, condition: Column | str) -> DataFrame:
    """Selection on explicit attributes; periods stay."""
    return df.where(condition)


def seq_project(df: DataFrame, columns: Sequence[str], distinct: bool = False, spec: PeriodSpec = SPEC) -> DataFrame:
    """Projection on explicit attributes and the period; duplicates stay unless ``distinct``."""
    out = df.select(*columns, *spec.columns)
    return coalesce_periods(normalise(out, spec), list(columns), spec) if distinct else out
