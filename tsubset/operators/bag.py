"""Duplicate-counting operators: sweeps over signed endpoints, and the forms of their results."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..model import SPEC, PeriodSpec, explicit, normalise, same_shape


def _events(df: DataFrame, by: list[str], spec: PeriodSpec, a: int, b: int) -> DataFrame:
    ends = F.array(
        F.struct(F.col(spec.start).alias("t"), F.lit(a).alias("a"), F.lit(b).alias("b")),
        F.struct(F.col(spec.stop).alias("t"), F.lit(-a).alias("a"), F.lit(-b).alias("b")),
    )
    return df.select(*by, F.inline(ends)).where("t IS NOT NULL")


def sweep(left: DataFrame, right: DataFrame, count: str, spec: PeriodSpec = SPEC) -> DataFrame:
    """``by, t, m``: from t on, ``count`` of the running multiplicities a and b; only where it changes.

    One exchange: the union of both sides' endpoints is dealt by value before anything is grouped, and
    grouping and windows reuse that.
    """
    by = explicit(left, spec)
    events = _events(left, by, spec, 1, 0).unionAll(_events(right, by, spec, 0, 1)).repartition(*[F.col(f"`{c}`") for c in by])
    sums = events.groupBy(*by, "t").agg(F.sum("a").alias("da"), F.sum("b").alias("db"))
    upto = Window.partitionBy(*by).orderBy("t").rowsBetween(Window.unboundedPreceding, 0)
    runs = sums.select(*by, "t", F.sum("da").over(upto).alias("a"), F.sum("db").over(upto).alias("b"), "da", "db")
    now = runs.select(*by, "t", F.expr(count).cast("long").alias("m"), (F.col("a") - F.col("da")).alias("a"), (F.col("b") - F.col("db")).alias("b"))
    return now.select(*by, "t", "m", F.expr(count).cast("long").alias("p")).where("m <> p")


def as_multiplicity(changes: DataFrame, by: list[str], spec: PeriodSpec = SPEC) -> DataFrame:
    """Maximal segments of constant count above 0."""
    order = Window.partitionBy(*by).orderBy("t")
    return changes.select(*by, F.col("t").alias(spec.start), F.lead("t").over(order).alias(spec.stop), F.col("m").alias("mult")).where("mult > 0")


def as_layers(changes: DataFrame, by: list[str], spec: PeriodSpec = SPEC) -> DataFrame:
    """Layer j holds the maximal periods of count j or more: the fewest rows that say the same.

    Changes are expanded, never whole segments: a rise from p to q starts layers p + 1 to q.
    """
    steps = F.when(F.col("m") > F.col("p"), F.sequence(F.col("p") + 1, F.col("m"))).otherwise(F.sequence(F.col("m") + 1, F.col("p")))
    ends = changes.select(*by, "t", (F.col("m") > F.col("p")).alias("up"), F.explode(steps).alias("layer"))
    order = Window.partitionBy(*by, "layer").orderBy("t")
    return ends.withColumn("__e", F.lead("t").over(order)).where("up").select(*by, F.col("t").alias(spec.start), F.col("__e").alias(spec.stop), "layer")


def _form(left: DataFrame, changes: DataFrame, form: str, spec: PeriodSpec) -> DataFrame:
    by = explicit(left, spec)
    if form == "multiplicity":
        return as_multiplicity(changes, by, spec)
    if form == "layers":
        return as_layers(changes, by, spec)
    if form == "rows":
        return as_layers(changes, by, spec).select(*left.columns)
    raise ValueError(f"form: {form}")


#: Results per instant as SQL of the two multiplicities.
DIFFERENCE = "greatest(a - b, 0L)"
INTERSECTION = "least(a, b)"


def _operate(kind: str, left, right, strategy, form, spec, pre_coalesce, options):
    from ..plans import baselines, kernels, planner

    if pre_coalesce != "none":
        raise ValueError("coalescing changes the duplicates that this operator counts")
    left, right = normalise(left, spec), normalise(same_shape(left, right, spec), spec)
    count = DIFFERENCE if kind == "difference" else INTERSECTION
    if strategy == "auto":
        strategy = planner.choose_for_skew(left, right, explicit(left, spec), plain="sweep")
        options |= {"slices": planner.slices_for(left.select(*spec.columns))} if strategy == "sliced" else {}
    if strategy == "sweep":
        return _form(left, sweep(left, right, count, spec), form, spec)
    if strategy == "merge":
        out = kernels.merge_bag(left, right, kind, spec, **options)
        return out if form == "merge_order" else reform(out, form, spec)
    if strategy == "sliced":
        return planner.sliced_bag(left, right, count, form, spec, **options)
    if strategy == "two_level":
        return _form(left, planner.two_level_sweep(left, right, count, spec, **options), form, spec)
    if strategy == "sql":
        return _form(left, baselines.sql_bag_changes(left, right, count, spec), form, spec)
    raise ValueError(f"strategy: {strategy}")


def reform(rows: DataFrame, form: str, spec: PeriodSpec = SPEC) -> DataFrame:
    """Any list of periods that is right at every instant, in one of the unique forms."""
    return _form(rows, sweep(rows, rows.limit(0), "a", spec), form, spec)


def seq_difference_all(left: DataFrame, right: DataFrame, strategy: str = "auto", form: str = "layers", spec: PeriodSpec = SPEC, pre_coalesce: str = "none", **options) -> DataFrame:
    """Each right period cancels one left copy at each of its instants: max(a - b, 0).

    Forms: ``layers`` and ``multiplicity`` are unique, ``rows`` is layers in the left's columns,
    ``merge_order`` (merge strategy) is what the kernel writes.
    """
    return _operate("difference", left, right, strategy, form, spec, pre_coalesce, options)


def seq_intersection_all(left: DataFrame, right: DataFrame, via: str = "direct", strategy: str = "auto", form: str = "layers", spec: PeriodSpec = SPEC, pre_coalesce: str = "none", **options) -> DataFrame:
    """min(a, b) at each instant, in one pass or as two differences."""
    if via == "two_differences":
        inner = seq_difference_all(left, right, strategy, "rows", spec, pre_coalesce, **options)
        return seq_difference_all(left, inner, strategy, form, spec, pre_coalesce, **options)
    return _operate("intersection", left, right, strategy, form, spec, pre_coalesce, options)
