"""Sequenced anti-semi-join and its physical strategies."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import SPEC, On, PeriodSpec, checkpointed, explicit, normalise, pairs
from .coalesce import coalesce_periods, coalesce_salted, gaps
from .semi import cut_to, key_match, overlap, renamed_right

RIGHT = PeriodSpec("__rs", "__re")
#: Coalesced periods of null-key rows that may be broadcast (24 bytes each).
BROADCAST_PERIODS = 200_000


def _prepared(left: DataFrame, right: DataFrame, on: On, spec: PeriodSpec, null_safe: bool, pre_coalesce: str, project_right: bool = True):
    left, right = normalise(left, spec), normalise(right, spec)
    if pre_coalesce in ("left", "both"):
        left = coalesce_periods(left, None, spec).select(*left.columns)
    r = renamed_right(right, on, spec, project_right)
    keys = [f"__k{i}" for i in range(len(pairs(on)))]
    if not null_safe:
        r = r.dropna(subset=keys)
    return left, r, keys


def gap_anti(left: DataFrame, right: DataFrame, on: On, spec: PeriodSpec = SPEC, null_safe: bool = False, pre_coalesce: str = "none", hint: str | None = None, materialise_right: bool = False) -> DataFrame:
    """Coalesce the right side, complement it per key, join the left with the gaps.

    Two exchanges when fused.  ``materialise_right`` writes the gaps first, so that both sides of the
    join come straight from an exchange and AQE can split a hot left key.
    """
    left, r, keys = _prepared(left, right, on, spec, null_safe, pre_coalesce)
    g = gaps(r, keys, RIGHT).withColumn("__some", F.lit(True))
    g = checkpointed(g) if materialise_right else g
    g = g.hint(hint) if hint else g
    joined = left.join(g, key_match(left, on, null_safe), "left")
    kept = joined.where(F.col("__some").isNull() | overlap(left, spec, "g_vs", "g_ve"))
    return kept.select(*cut_to(left, spec, "g_vs", "g_ve"))


def element_anti(left: DataFrame, right: DataFrame, on: On, spec: PeriodSpec = SPEC, null_safe: bool = False) -> DataFrame:
    """Temporal elements: fold each key's right periods over an array of what is left of a left row."""
    left, r, keys = _prepared(left, right, on, spec, null_safe, "none")
    sets = r.groupBy(*keys).agg(F.array_sort(F.collect_list(F.struct("__rs", "__re"))).alias("__set"))
    joined = left.join(sets, key_match(left, on, null_safe), "left")
    whole = F.array(F.struct(left[spec.start].alias("s"), left[spec.stop].alias("e")))

    def without(rest, p):
        def cut(x):
            apart = (x["e"].isNotNull() & (x["e"] <= p["__rs"])) | (p["__re"].isNotNull() & (p["__re"] <= x["s"]))
            early = F.when(x["s"] < p["__rs"], F.struct(x["s"].alias("s"), F.least(x["e"], p["__rs"]).alias("e")))
            late = F.when(p["__re"].isNotNull() & (x["e"].isNull() | (p["__re"] < x["e"])), F.struct(F.greatest(x["s"], p["__re"]).alias("s"), x["e"].alias("e")))
            return F.when(apart, F.array(x)).otherwise(F.array_compact(F.array(early, late)))

        return F.flatten(F.transform(rest, cut))

    rest = F.when(F.col("__set").isNull(), whole).otherwise(F.aggregate("__set", whole, without))
    out = joined.withColumn("__p", F.explode(rest))
    new = {spec.start: F.col("__p.s"), spec.stop: F.col("__p.e")}
    return out.select(*[new[c].alias(c) if c in new else left[c] for c in left.columns])


def postprocess_anti(left: DataFrame, right: DataFrame, on: On, spec: PeriodSpec = SPEC, null_safe: bool = False, repair: bool = True) -> DataFrame:
    """Pairwise pieces as if pairs were independent, repaired afterwards.

    A left row's answer is where the pieces of *all* its pairs overlap; ``repair=False`` shows the
    pairwise pieces alone, which may hold time that another right row removes.
    """
    left, r, keys = _prepared(left, right, on, spec, null_safe, "none")
    cols = explicit(left, spec)
    s, e = spec.columns
    tagged = left.withColumn("__id", F.monotonically_increasing_id())
    joined = tagged.join(r.withColumn("__some", F.lit(True)), key_match(tagged, on, null_safe), "left")
    early = F.struct(F.col(s).alias("ps"), F.least(e, "__rs").alias("pe"))
    late = F.struct(F.greatest(s, "__re").alias("ps"), F.col(e).alias("pe"))
    has_early = F.col(s) < F.col("__rs")
    has_late = F.col("__re").isNotNull() & (F.col(e).isNull() | (F.col("__re") < F.col(e)))
    whole = F.array(F.struct(F.col(s).alias("ps"), F.col(e).alias("pe")))
    parts = F.when(F.col("__some").isNull(), whole).otherwise(F.array_compact(F.array(F.when(has_early, early), F.when(has_late, late))))
    pieces = joined.withColumn("__parts", parts)
    if not repair:
        out = pieces.select("*", F.inline("__parts")).drop(s, e).withColumnsRenamed({"ps": s, "pe": e})
        return out.select(*left.columns)
    # an event for every end of a piece; a left row's pairs are counted with them
    none = F.array(F.struct(F.lit(None).cast(left.schema[s].dataType).alias("t"), F.lit(0).alias("d"), F.lit(1).alias("pair")))
    ends = F.flatten(F.transform("__parts", lambda p: F.array(F.struct(p["ps"].alias("t"), F.lit(1).alias("d"), F.lit(0).alias("pair")), F.struct(p["pe"].alias("t"), F.lit(-1).alias("d"), F.lit(0).alias("pair")))))
    events = pieces.select("__id", *cols, F.inline(F.concat(none, ends)))
    from pyspark.sql import Window

    sums = events.groupBy("__id", *cols, "t").agg(F.sum("d").alias("d"), F.sum("pair").alias("pairs"))
    per = Window.partitionBy("__id", *cols)
    order = per.orderBy(F.col("t").asc_nulls_last())
    run = sums.withColumn("__n", F.sum("pairs").over(per)).where(F.col("t").isNotNull()).select(
        "*", F.sum("d").over(order.rowsBetween(Window.unboundedPreceding, 0)).alias("__m"), F.lead("t").over(order).alias("__e")
    )
    full = run.where(F.col("__m") == F.col("__n")).select("__id", *cols, F.col("t").alias(s), F.col("__e").alias(e))
    return coalesce_periods(full, ["__id", *cols], spec).select(*left.columns)


def not_in_anti(left: DataFrame, right: DataFrame, on: On, spec: PeriodSpec = SPEC, **options) -> DataFrame:
    """Sequenced NOT IN: unknown comparisons keep nothing.

    While any null right key is valid, no left row is in the answer; a null left key is in it only
    while the right side is empty.
    """
    left, right = normalise(left, spec), normalise(right, spec)
    (lk, rk), *more = pairs(on)
    if more:
        raise ValueError("NOT IN takes one join attribute")
    known = gap_anti(left.where(F.col(lk).isNotNull()), right, on, spec, **options)
    unknown = left.where(F.col(lk).isNull())
    times = right.select(F.col(rk).alias("__key"), F.col(spec.start).alias("__rs"), F.col(spec.stop).alias("__re"))
    blind = times.where(F.col("__key").isNull()).drop("__key")
    return subtract_periods(known, blind, spec).unionByName(subtract_periods(unknown, times.drop("__key"), spec))


def subtract_periods(left: DataFrame, periods: DataFrame, spec: PeriodSpec = SPEC) -> DataFrame:
    """Every left row without any of the given periods (``__rs, __re``), whatever its key.

    The coalesced periods' gaps are broadcast if few; otherwise time is sliced and the slice is the key.
    """
    merged = checkpointed(coalesce_salted(periods.withColumn("__all", F.lit(0)), ["__all"], spec=RIGHT))
    if merged.count() <= BROADCAST_PERIODS:
        g = gaps(merged, ["__all"], RIGHT).withColumn("__some", F.lit(True))
        if merged.isEmpty():
            return left
        joined = left.join(F.broadcast(g), overlap(left, spec, "g_vs", "g_ve"))
        return joined.select(*cut_to(left, spec, "g_vs", "g_ve"))
    from ..plans.planner import sliced_anti

    r = merged.select(F.lit(0).alias("__one"), F.col("__rs").alias(spec.start), F.col("__re").alias(spec.stop))
    return sliced_anti(left.withColumn("__one", F.lit(0)), r, "__one", spec=spec).drop("__one")


def seq_anti(
    left: DataFrame,
    right: DataFrame,
    on: On,
    strategy: str = "auto",
    spec: PeriodSpec = SPEC,
    null_aware: bool = False,
    null_safe: bool = False,
    pre_coalesce: str = "none",
    project_right: bool = True,
    **options,
) -> DataFrame:
    """Left rows restricted to times without a match; at most l * r + l rows.

    Strategies: ``gap`` (default), ``merge`` (sorted Arrow kernel), ``cogroup`` (the same kernel over
    hashed groups), ``hash`` (gap join over hashed partitions), ``fold``, ``postprocess``, ``sql``, ``cases``, ``nested``, ``sliced``,
    or ``auto``: ``sliced`` where counts find a hot key, else ``gap``.  ``null_safe`` (nulls equal nulls) and
    ``pre_coalesce`` hold for all of them; only ``merge`` can carry the right side's other columns along.
    """
    from ..plans import baselines, kernels, planner

    if null_aware:
        return not_in_anti(left, right, on, spec, **options)
    if not project_right and strategy != "merge":
        raise ValueError(f"{strategy}: only the merge strategy can leave the right side unprojected")
    left, right = normalise(left, spec), normalise(right, spec)
    if pre_coalesce in ("left", "both"):
        left = coalesce_periods(left, None, spec).select(*left.columns)
    if pre_coalesce in ("right", "both") and project_right:
        right = coalesce_periods(right, list(dict.fromkeys(r for _, r in pairs(on))), spec)
    if strategy == "auto":
        strategy = planner.choose_for_skew(left, right, on)
        options |= {"slices": planner.slices_for(left.select(*spec.columns))} if strategy == "sliced" else {}
    if strategy in ("gap", "hash"):
        hint = {"hint": "shuffle_hash"} if strategy == "hash" else {}
        return gap_anti(left, right, on, spec, null_safe, **(hint | options))
    if strategy == "merge":
        return kernels.merge_anti(left, right, on, spec, null_safe, project_right=project_right, **options)
    others = {
        "cogroup": kernels.cogroup_anti,
        "fold": element_anti,
        "postprocess": postprocess_anti,
        "sliced": planner.sliced_anti,
        "sql": baselines.sql_anti,
        "cases": baselines.sql_anti_cases,
        "nested": baselines.nested_anti,
    }
    return others[strategy](left, right, on, spec=spec, null_safe=null_safe, **options)
