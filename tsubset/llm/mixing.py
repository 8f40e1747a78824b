"""Mixing sources to target weights: subset-sum budget fitting over counts by exact length.

Each source gets a share of the word budget by weight, stopped at ``max_epochs`` times its size.  What
a whole number of passes leaves over is fitted on the histogram of exact lengths: a proportional share
of every length, then a bounded-knapsack dynamic program for the words that are still missing.  The
plan says how many documents of each (source, length) are taken once more; which ones is decided by a
seeded hash, through one cut-off key per (source, length).

Nulls: a null text has 0 words and is never taken; a null source is a source of its own, ordered last;
a null ``doc_id`` is an id like any other.  Rows of one id and one text are copies; a plan that takes some
of them once more says how many, and rows are counted off where they lie.  An empty table gives no rows.
Sources are few: their targets are found in one task, which holds a row for each.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import checkpointed, n_words

#: Cut-off tables of up to this many rows (of about 60 bytes) are broadcast; larger ones are joined by shuffle.
BROADCAST_ROWS = 50_000
#: Expected rows of a rank bucket.
BUCKET_ROWS = 256


@dataclass(frozen=True)
class MixSpec:
    """``weights`` repeat over the sources in code point order; ``share`` is the budget over all words."""

    weights: tuple[int, ...] = (3, 1, 2)
    share_percent: int = 150
    max_epochs: int = 2
    seed: int = 42
    dp_words: int = 65_536


def targets(per_source: DataFrame, spec: MixSpec) -> DataFrame:
    """``source, source_size`` -> plus ``target``: budget by weight, water-filled under the caps.

    Works on one row per source.  A source is capped where even the level that is left after capping
    every source of a smaller cap per weight exceeds its own; all sums are whole numbers, so reruns agree.
    """
    k = len(spec.weights)
    by_code_point = Window.orderBy(F.col("source").asc_nulls_last())
    weight = F.element_at(F.array(*[F.lit(w) for w in spec.weights]), (F.col("rank") % k + 1).cast("int"))
    w = per_source.withColumn("rank", F.row_number().over(by_code_point) - 1).withColumn("weight", weight.cast("long"))
    w = w.withColumn("cap", F.col("source_size") * spec.max_epochs)
    order = Window.orderBy((F.col("cap") / F.col("weight")).asc(), "rank")
    before, rest = order.rowsBetween(Window.unboundedPreceding, -1), order.rowsBetween(0, Window.unboundedFollowing)
    whole = Window.partitionBy(F.lit(1))
    budget = F.sum("source_size").over(whole) * spec.share_percent / 100
    w = w.withColumn("budget", budget)
    w = w.withColumn("level", (F.col("budget") - F.coalesce(F.sum("cap").over(before), F.lit(0))) / F.sum("weight").over(rest))
    w = w.withColumn("capped", F.col("cap") / F.col("weight") <= F.col("level"))
    left = F.col("budget") - F.sum(F.when(F.col("capped"), F.col("cap")).otherwise(0)).over(whole)
    level = left / F.sum(F.when(~F.col("capped"), F.col("weight")).otherwise(0)).over(whole)
    target = F.when(F.col("capped"), F.col("cap").cast("double")).otherwise(F.col("weight") * level)
    return w.select("source", "source_size", target.alias("target"))


def fit_counts(lengths: np.ndarray, counts: np.ndarray, budget: int, dp_words: int, seed: int) -> np.ndarray:
    """How many documents of each length to take so that their words come as near ``budget`` as can be.

    Proportional floor shares first; what is missing then is a bounded knapsack.  It is solved with a table of
    ``dp_words`` first, single documents filling what goes beyond; if that leaves any words that a multiple of the
    lengths' common divisor could fill, it is solved again with a larger table, at last one over all that is missing.
    So what is returned is the best there is above the floor shares, at any budget.
    """
    take = np.zeros(len(lengths), np.int64)
    total = int((lengths * counts).sum())
    if budget <= 0 or total <= 0:
        return take
    if budget >= total:
        return counts.astype(np.int64).copy()
    take = np.array([int(c) * budget // total for c in counts], np.int64)
    missing, spare = budget - int((lengths * take).sum()), counts - take
    order = np.random.default_rng(seed).permutation(len(lengths))
    step = math.gcd(*(int(x) for x in lengths[spare > 0])) or 1
    while True:
        more = _fill(lengths, spare, missing, dp_words, order, step)
        if missing - int((lengths * more).sum()) < step or dp_words * step >= missing:
            return take + more
        dp_words *= 4


def _fill(lengths: np.ndarray, spare: np.ndarray, missing: int, dp_words: int, order: np.ndarray, step: int) -> np.ndarray:
    """How many more of each length, within ``missing`` words: single ones in the given order while more than
    ``dp_words`` steps are missing, then a reachability table over what is left (each count is split in powers of
    two; ``via[s]`` is the item that first reached ``s``, so the way back needs one array)."""
    take, spare = np.zeros(len(lengths), np.int64), spare.copy()
    for most in (1, None):  # one document of each length, then as many as fit
        for i in order:
            if missing <= dp_words * step:
                break
            n = min(int(spare[i]), missing // int(lengths[i]), most or missing)
            take[i], spare[i], missing = take[i] + n, spare[i] - n, missing - n * int(lengths[i])
    top = min(missing // step, dp_words)
    items: list[tuple[int, int]] = []
    via = np.full(top + 1, -1, np.int32)
    reach = np.zeros(top + 1, bool)
    reach[0] = True
    for i in order:
        size = int(lengths[i]) // step
        left, chunk = min(int(spare[i]), top // size if size else 0), 1
        while left > 0 and not reach[top]:
            n = min(chunk, left)
            at = n * size
            fresh = np.flatnonzero(reach[: top + 1 - at] & ~reach[at:]) + at if at <= top else []
            if len(fresh):
                reach[fresh], via[fresh] = True, len(items)
                items.append((int(i), n))
            left, chunk = left - n, chunk * 2
        if reach[top]:
            break
    at = int(np.flatnonzero(reach)[-1])
    while at > 0:
        i, n = items[via[at]]
        take[i] += n
        at -= n * int(lengths[i]) // step
    return take


UNIT = ("__source", "__size", "__key", "__id", "__th")


def _measured(docs: DataFrame, spec: MixSpec, doc_id: str, source: str, text: str) -> list[Column]:
    """What tells rows apart; copies of one id and text share all of it."""
    doc, words = F.col(f"`{doc_id}`"), F.xxhash64(F.col(f"`{text}`").cast("string"))
    return [
        F.col(f"`{source}`").cast("string").alias("__source"),
        n_words(F.col(f"`{text}`")).alias("__size"),
        F.shiftrightunsigned(F.xxhash64(doc, words, F.lit(spec.seed)), 1).alias("__key"),
        F.xxhash64(doc).alias("__id"),
        words.alias("__th"),
    ]


def mix_plan(measured: DataFrame, spec: MixSpec) -> DataFrame:
    """One row per (source, length): passes that all take, and the last key that takes one more.

    ``measured`` is read several times; give it a checkpoint.
    """
    hist = checkpointed(measured.groupBy("__source", "__size").agg(F.count(F.lit(1)).alias("n")))
    goal = targets(hist.groupBy(F.col("__source").alias("source")).agg(F.sum(F.col("__size") * F.col("n")).alias("source_size")), spec)
    lengths = hist.join(goal, hist["__source"].eqNullSafe(goal["source"])).drop("source")
    max_epochs, dp_words, seed = spec.max_epochs, spec.dp_words, spec.seed

    def fit(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("__size", ignore_index=True)
        size, target = int(pdf["source_size"].iloc[0]), float(pdf["target"].iloc[0])
        passes = min(max_epochs, int(target // size)) if size else 0
        rest = round(target - passes * size) if passes < max_epochs else 0
        some = (pdf["__size"] > 0).to_numpy()
        extra = np.zeros(len(pdf), np.int64)
        extra[some] = fit_counts(pdf["__size"].to_numpy()[some], pdf["n"].to_numpy()[some], rest, dp_words, seed)
        return pdf.assign(passes=passes, extra=extra)

    schema = "__source string, __size long, n long, source_size long, target double, passes long, extra long"
    plan = checkpointed(lengths.groupBy("__source").applyInPandas(fit, schema))
    # the extra-th smallest key of each (source, length) that is neither taken whole nor left out
    cut = plan.where((F.col("extra") > 0) & (F.col("extra") < F.col("n"))).select(
        F.col("__source").alias("cs"), F.col("__size").alias("cl"), "extra", F.ceil(F.col("n") / BUCKET_ROWS).alias("nb")
    )
    on = measured["__source"].eqNullSafe(cut["cs"]) & (measured["__size"] == cut["cl"])
    bucket = F.floor(F.shiftright("__key", 32) * F.col("nb") / F.lit(2**31))
    near = measured.join(F.broadcast(cut) if cut.count() <= BROADCAST_ROWS else cut, on)
    inside = checkpointed(near.groupBy(*UNIT, "extra", bucket.alias("b")).agg(F.count(F.lit(1)).alias("m")))
    per_bucket = inside.groupBy("__source", "__size", "b").agg(F.sum("m").alias("m"), F.first("extra").alias("extra"))
    earlier = Window.partitionBy("__source", "__size").orderBy("b").rowsBetween(Window.unboundedPreceding, -1)
    edge = per_bucket.withColumn("before", F.coalesce(F.sum("m").over(earlier), F.lit(0)))
    edge = edge.where((F.col("before") < F.col("extra")) & (F.col("before") + F.col("m") >= F.col("extra")))
    edge = edge.select(F.col("__source").alias("es"), F.col("__size").alias("el"), F.col("b").alias("eb"), (F.col("extra") - F.col("before")).alias("nth"))
    on = inside["__source"].eqNullSafe(edge["es"]) & (inside["__size"] == edge["el"]) & (inside["b"] == edge["eb"])
    upto = Window.partitionBy("es", "el", "eb").orderBy("__key", "__id", "__th").rowsBetween(Window.unboundedPreceding, 0)
    cuts = inside.join(edge, on).withColumn("rest", F.col("nth") - F.sum("m").over(upto) + F.col("m"))
    cuts = cuts.where((F.col("rest") > 0) & (F.col("rest") <= F.col("m")))
    cuts = cuts.select("es", "el", F.col("__key").alias("ck"), F.col("__id").alias("ci"), F.col("__th").alias("ct"), F.col("rest").alias("cut_n"), F.col("m").alias("cut_m"))
    joined = plan.join(cuts, plan["__source"].eqNullSafe(cuts["es"]) & (plan["__size"] == cuts["el"]), "left")
    top = F.lit(2**63 - 1)
    some = (F.col("extra") > 0) & (F.col("extra") < F.col("n"))
    return joined.select(
        F.col("__source").alias("p_source"),
        F.col("__size").alias("p_size"),
        "source_size",
        "target",
        "passes",
        F.when(F.col("extra") == 0, F.lit(-1)).when(F.col("extra") == F.col("n"), top).otherwise(F.col("ck")).alias("cut_key"),
        F.when(some, F.col("ci")).otherwise(top).alias("cut_id"),
        F.when(some, F.col("ct")).otherwise(top).alias("cut_th"),
        F.when(some, F.col("cut_n")).alias("cut_n"),
        F.when(some, F.col("cut_m")).alias("cut_m"),
    )


def _counted_off(rows: DataFrame) -> DataFrame:
    """Add ``__nth``: copies of a unit numbered from 1 by where they lie after a checkpoint; no unit meets in one task."""
    fixed = checkpointed(rows).withColumn("__part", F.spark_partition_id()).withColumn("__pos", F.monotonically_increasing_id())
    of = fixed.groupBy(*UNIT, "__part").agg(F.count(F.lit(1)).alias("c"))
    earlier = Window.partitionBy(*UNIT).orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)
    of = of.select(*[F.col(c).alias(f"o{c}") for c in UNIT], F.col("__part").alias("o_part"), F.coalesce(F.sum("c").over(earlier), F.lit(0)).alias("__before"))
    same = fixed["__part"] == of["o_part"]
    for c in UNIT:
        same = same & fixed[c].eqNullSafe(of[f"o{c}"])
    numbered = fixed.join(F.broadcast(of) if of.count() <= BROADCAST_ROWS else of, same)
    here = Window.partitionBy(*UNIT, "__part").orderBy("__pos")
    return numbered.withColumn("__nth", F.col("__before") + F.row_number().over(here))


def with_copies(measured: DataFrame, plan: DataFrame) -> DataFrame:
    """Join the plan to its rows and add ``__copies``: how often the mix takes each."""
    plan = checkpointed(plan)
    side = F.broadcast(plan) if plan.count() <= BROADCAST_ROWS else plan
    j = measured.join(side, measured["__source"].eqNullSafe(side["p_source"]) & (measured["__size"] == side["p_size"]))
    row, cut = F.struct("__key", "__id", "__th"), F.struct("cut_key", "cut_id", "cut_th")
    at_cut = (F.col("__key") == F.col("cut_key")) & (F.col("__id") == F.col("cut_id")) & (F.col("__th") == F.col("cut_th"))
    split = F.coalesce(at_cut & (F.col("cut_n") < F.col("cut_m")), F.lit(False))

    def counted(df: DataFrame, once_more: Column) -> DataFrame:
        copies = F.when(F.col("__size") == 0, F.lit(0)).otherwise(F.col("passes") + once_more.cast("long"))
        return df.select(*j.columns, copies.cast("long").alias("__copies"))

    whole = (F.col("__key") < F.col("cut_key")) | ((F.col("__key") == F.col("cut_key")) & (row <= cut))
    if plan.where(F.col("cut_n") < F.col("cut_m")).isEmpty():
        return counted(j, whole)
    return counted(j.where(~split), whole).unionByName(counted(_counted_off(j.where(split)), F.col("__nth") <= F.col("cut_n")))


def mix(docs: DataFrame, spec: MixSpec = MixSpec(), doc_id: str = "doc_id", source: str = "source", text: str = "text") -> DataFrame:
    """``doc_id, size, source_size, target, taken`` of every row of ``docs``."""
    rows = checkpointed(docs.select(F.col(f"`{doc_id}`").alias("__doc"), *_measured(docs, spec, doc_id, source, text)))
    j = with_copies(rows, mix_plan(rows, spec))
    return j.select(
        F.col("__doc").alias("doc_id"), F.col("__size").alias("size"), "source_size", "target", (F.col("__copies") * F.col("__size")).alias("taken")
    )


def apply_mix(docs: DataFrame, spec: MixSpec = MixSpec(), doc_id: str = "doc_id", source: str = "source", text: str = "text") -> DataFrame:
    """The mixed rows themselves, with the columns of ``docs``: each as often as it is taken."""
    whole = F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("__row")  # apart from the plan's own names
    measures = _measured(docs, spec, doc_id, source, text)
    plan = mix_plan(checkpointed(docs.select(*measures)), spec)
    j = with_copies(docs.select(whole, *measures), plan)
    taken = j.where(F.col("__copies") > 0)
    return taken.select("__row", F.explode(F.array_repeat(F.lit(1), F.col("__copies").cast("int")))).select("__row.*")
