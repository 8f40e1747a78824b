"""Sequenced join and semi-join: independent pairs, one equi join with an overlap residual."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.periods import before_stop
from ..model import SPEC, On, PeriodSpec, explicit, normalise, pairs
from .coalesce import coalesce_periods


def renamed_right(right: DataFrame, on: On, spec: PeriodSpec, project: bool = True) -> DataFrame:
    """The right side under names that cannot clash: ``__k0.., __rs, __re``, and ``__x_*`` unless projected away."""
    keys = [F.col(f"`{r}`").alias(f"__k{i}") for i, (_, r) in enumerate(pairs(on))]
    rest = [] if project else [F.col(f"`{c}`").alias(f"__x_{c}") for c in explicit(right, spec)]
    return right.select(*keys, F.col(spec.start).alias("__rs"), F.col(spec.stop).alias("__re"), *rest)


def key_match(left: DataFrame, on: On, null_safe: bool = False) -> Column:
    """Equality of the join attributes; nulls meet nulls only if asked for."""
    out = F.lit(True)
    for i, (l, _) in enumerate(pairs(on)):
        a, b = left[l], F.col(f"__k{i}")
        out = out & (a.eqNullSafe(b) if null_safe else a == b)
    return out


def overlap(left: DataFrame, spec: PeriodSpec, start: str = "__rs", stop: str = "__re") -> Column:
    return before_stop(left[spec.start], F.col(stop)) & (F.col(start).isNull() | before_stop(F.col(start), left[spec.stop]))


def cut_to(left: DataFrame, spec: PeriodSpec, start: str = "__rs", stop: str = "__re") -> list[Column]:
    """Left columns in order, the period cut to the right one's."""
    new = {spec.start: F.greatest(left[spec.start], F.col(start)), spec.stop: F.least(left[spec.stop], F.col(stop))}
    return [new[c].alias(c) if c in new else left[c] for c in left.columns]


def seq_join(left: DataFrame, right: DataFrame, on: On, spec: PeriodSpec = SPEC, hint: str | None = None) -> DataFrame:
    """Pairs of matching rows over their common instants: left columns, then right ones that are not join attributes."""
    left, right = normalise(left, spec), normalise(right, spec)
    taken = {r for _, r in pairs(on)}
    extra = [c for c in explicit(right, spec) if c not in taken]
    r = renamed_right(right, on, spec, project=False)
    r = r.hint(hint) if hint else r
    joined = left.join(r, key_match(left, on) & overlap(left, spec))
    names = [c if c not in left.columns else f"r_{c}" for c in extra]
    return joined.select(*cut_to(left, spec), *[F.col(f"`__x_{c}`").alias(n) for c, n in zip(extra, names, strict=True)])


def seq_semi(
    left: DataFrame,
    right: DataFrame,
    on: On,
    mode: str = "per_match",
    spec: PeriodSpec = SPEC,
    pre_coalesce: str = "none",
    project_right: bool = True,
    null_safe: bool = False,
    hint: str | None = None,
) -> DataFrame:
    """Left rows restricted to times with a match.

    ``per_match``: a row for every overlapping pair.  ``snapshot``: the right side is coalesced on the
    join attributes first, so no instant repeats, as EXISTS wants.  ``coalesced``: the result's
    value-equivalent rows are merged as well.  ``pre_coalesce`` (``left``, ``right``, ``both``) merges
    inputs; merging the left is for sets, as it drops its duplicates.
    """
    left, right = normalise(left, spec), normalise(right, spec)
    if pre_coalesce in ("left", "both"):
        left = coalesce_periods(left, None, spec).select(*left.columns)
    r = renamed_right(right, on, spec, project_right)
    if mode in ("snapshot", "coalesced") or pre_coalesce in ("right", "both"):
        keys = [c for c in r.columns if c.startswith("__k")]
        r = coalesce_periods(r, keys, PeriodSpec("__rs", "__re"))
    r = r.hint(hint) if hint else r
    out = left.join(r, key_match(left, on, null_safe) & overlap(left, spec)).select(*cut_to(left, spec))
    return coalesce_periods(out, None, spec).select(*left.columns) if mode == "coalesced" else out
