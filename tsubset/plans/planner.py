"""Strategy choice, and plans for hot keys: time slices with stitching, and two-level sums."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..model import SPEC, On, PeriodSpec, checkpointed, explicit, from_long, normalise, pairs, to_long
from ..operators.coalesce import coalesce_periods

#: A key with this many rows on one side is worth slicing.
HOT_ROWS = 5_000_000
#: The least a row of an operand takes: a key and two times of 8 bytes, as Catalyst estimates them.
ROW_BYTES = 24


def plan_bytes(df: DataFrame) -> int:
    """Catalyst's size estimate; no job."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def hottest_key(df: DataFrame, keys: list[str]) -> int:
    """Rows of the most frequent key; an aggregate that is combined before it is shuffled."""
    return df.groupBy(*keys).count().agg(F.max("count")).first()[0] or 0


def may_be_hot(df: DataFrame, hot_rows: int = HOT_ROWS) -> bool:
    """Whether a side is large enough to hold a hot key at all; Catalyst's estimate, no job."""
    return plan_bytes(df) >= hot_rows * ROW_BYTES


def choose_for_skew(left: DataFrame, right: DataFrame, on: On, hot_rows: int = HOT_ROWS, plain: str = "gap") -> str:
    """``sliced`` where counts by key find a hot one on either side, else ``plain``.

    Only sides that are large enough to hold a hot key are counted.
    """
    sides = ((left, [l for l, _ in pairs(on)]), (right, [r for _, r in pairs(on)]))
    hot = any(may_be_hot(df, hot_rows) and hottest_key(df, keys) > hot_rows for df, keys in sides)
    return "sliced" if hot else plain


def slices_for(df: DataFrame, hot_rows: int = HOT_ROWS) -> int:
    """As many slices as it takes to bring a key that holds everything down to ``hot_rows`` rows a slice."""
    return int(min(4096, max(8, -(-plan_bytes(df) // (hot_rows * ROW_BYTES)))))


def slice_bounds(df: DataFrame, slices: int, spec: PeriodSpec = SPEC) -> list[int]:
    """Up to ``slices - 1`` inner bounds, as whole numbers, near the quantiles of the starts."""
    kind = df.schema[spec.start].dataType
    probs = [i / slices for i in range(1, slices)]
    found = df.agg(F.percentile_approx(to_long(F.col(spec.start), kind), probs, 1000)).first()[0] if probs else None
    return sorted(set(found or []))


def _index(t: Column, bounds: list[Column]) -> Column:
    """How many bounds are at or before ``t``."""
    return sum([F.when(b <= t, 1).otherwise(0) for b in bounds], F.lit(0))


def slice_time(df: DataFrame, bounds: list[int], spec: PeriodSpec = SPEC, out: str = "__slice") -> DataFrame:
    """A row for every slice that a period meets, clipped to it."""
    if not bounds:
        return df.withColumn(out, F.lit(0))
    kind = df.schema[spec.start].dataType
    at = [from_long(F.lit(b), kind) for b in bounds]
    s, e = spec.columns
    # the last slice a period meets: bounds strictly before its stop
    last = F.when(F.col(e).isNull(), F.lit(len(at))).otherwise(sum([F.when(b < F.col(e), 1).otherwise(0) for b in at], F.lit(0)))
    cut = df.withColumn(out, F.explode(F.sequence(_index(F.col(s), at), last)))
    null = F.lit(None).cast(kind)
    lows, highs = F.array(null, *at), F.array(*at, null)
    return cut.withColumns({s: F.greatest(s, F.element_at(lows, F.col(out) + 1)), e: F.least(e, F.element_at(highs, F.col(out) + 1))})


def stitch(pieces: DataFrame, by: list[str], bounds: list[int], spec: PeriodSpec = SPEC) -> DataFrame:
    """Merge pieces that meet at a slice bound; only those that touch one are shuffled."""
    if not bounds:
        return pieces.select(*by, *spec.columns)
    kind = pieces.schema[spec.start].dataType
    at = [from_long(F.lit(b), kind) for b in bounds]
    edge = F.coalesce(F.col(spec.start).isin(*at), F.lit(False)) | F.coalesce(F.col(spec.stop).isin(*at), F.lit(False))
    tagged = pieces.select(*by, *spec.columns)
    return tagged.where(~edge).unionByName(coalesce_periods(tagged.where(edge), by, spec))


def sliced_anti(left: DataFrame, right: DataFrame, on: On, slices: int = 8, spec: PeriodSpec = SPEC, null_safe: bool = False) -> DataFrame:
    """Anti-semi-join per (key, time slice), so that one key is worked on by many tasks."""
    from ..operators.anti import gap_anti

    left, right = normalise(left, spec), normalise(right, spec)
    tagged = checkpointed(left.withColumn("__id", F.monotonically_increasing_id()))  # ids must survive a retry
    bounds = slice_bounds(tagged, slices, spec)
    out = gap_anti(slice_time(tagged, bounds, spec), slice_time(right, bounds, spec), [*pairs(on), ("__slice", "__slice")], spec, null_safe)
    return stitch(out, [*explicit(left, spec), "__id"], bounds, spec).select(*left.columns)


def sliced_bag(left: DataFrame, right: DataFrame, count: str, form: str, spec: PeriodSpec = SPEC, slices: int = 8) -> DataFrame:
    """Duplicate-counting sweep per (value, time slice), stitched by count or layer."""
    from ..operators.bag import as_layers, as_multiplicity, sweep

    bounds = slice_bounds(left, slices, spec)
    l, r = slice_time(left, bounds, spec), slice_time(right, bounds, spec)
    by = explicit(l, spec)
    changes = sweep(l, r, count, spec)
    done = as_multiplicity(changes, by, spec) if form == "multiplicity" else as_layers(changes, by, spec)
    what = "mult" if form == "multiplicity" else "layer"
    out = stitch(done, [*explicit(left, spec), what], bounds, spec)
    return out.select(*left.columns) if form == "rows" else out.select(*explicit(left, spec), *spec.columns, what)


def two_level_sweep(left: DataFrame, right: DataFrame, count: str, spec: PeriodSpec = SPEC, slices: int = 8) -> DataFrame:
    """The sweep's changes by two-level prefix sums: totals per (value, bin), carried into sums within bins.

    Long periods are not replicated: only their endpoints are binned.
    """
    from ..operators.bag import _events

    by = explicit(left, spec)
    kind = left.schema[spec.start].dataType
    at = [from_long(F.lit(b), kind) for b in slice_bounds(left, slices, spec)]
    events = _events(left, by, spec, 1, 0).unionAll(_events(right, by, spec, 0, 1)).withColumn("__bin", _index(F.col("t"), at))
    sums = events.groupBy(*by, "__bin", "t").agg(F.sum("a").alias("a"), F.sum("b").alias("b"))
    bins = sums.groupBy(*by, "__bin").agg(F.sum("a").alias("ta"), F.sum("b").alias("tb"))
    earlier = Window.partitionBy(*by).orderBy("__bin").rowsBetween(Window.unboundedPreceding, -1)
    zero = F.lit(0).cast("long")
    carry = bins.select(*[F.col(f"`{c}`").alias(f"__c{i}") for i, c in enumerate(by)], F.col("__bin").alias("__cb"), F.coalesce(F.sum("ta").over(earlier), zero).alias("ca"), F.coalesce(F.sum("tb").over(earlier), zero).alias("cb"))
    match = F.col("__bin") == F.col("__cb")
    for i, c in enumerate(by):
        match = match & sums[c].eqNullSafe(F.col(f"__c{i}"))
    here = Window.partitionBy(*by, "__bin").orderBy("t").rowsBetween(Window.unboundedPreceding, 0)
    joined = sums.join(carry, match)
    runs = joined.select(*by, "t", (F.col("ca") + F.sum("a").over(here)).alias("a"), (F.col("cb") + F.sum("b").over(here)).alias("b"), F.col("a").alias("da"), F.col("b").alias("db"))
    m = runs.select(*by, "t", F.expr(count).cast("long").alias("m"), (F.col("a") - F.col("da")).alias("a"), (F.col("b") - F.col("db")).alias("b"))
    return m.select(*by, "t", "m", F.expr(count).cast("long").alias("p")).where("m <> p")


def range_join(left: DataFrame, right: DataFrame, on: On, bin_width: int, spec: PeriodSpec = SPEC) -> DataFrame:
    """Overlapping pairs by (key, time bin); a pair is kept only in the bin of its later start."""
    from ..operators.semi import cut_to, key_match, overlap, renamed_right

    left, right = normalise(left, spec), normalise(right, spec)
    kind = left.schema[spec.start].dataType
    hi = left.agg(F.max(to_long(F.col(spec.start), kind))).first()[0]
    top = max(hi or 0, right.agg(F.max(to_long(F.col(spec.start), kind))).first()[0] or 0)
    bin_of = lambda c: F.floor(to_long(c, kind) / bin_width)
    bins = lambda s, e: F.sequence(bin_of(s), F.greatest(bin_of(s), F.least(F.floor((F.coalesce(to_long(e, kind), F.lit(top + 1)) - 1) / bin_width), F.floor(F.lit(top) / bin_width))))
    l = left.withColumn("__bin", F.explode(bins(F.col(spec.start), F.col(spec.stop))))
    r = renamed_right(right, on, spec).withColumn("__rbin", F.explode(bins(F.col("__rs"), F.col("__re"))))
    joined = l.join(r, key_match(l, on) & (F.col("__bin") == F.col("__rbin")) & overlap(l, spec))
    once = joined.where(bin_of(F.greatest(F.col(spec.start), F.col("__rs"))) == F.col("__bin"))
    return once.select(*[c for c in cut_to(l, spec)]).drop("__bin")

