"""Sorted-merge kernels over Arrow batches: the right group of one key is all the state they keep.

Spark deals both sides by key and sorts each partition by (key, side, order columns); a kernel then
reads one partition as a stream, right rows of a key before its left rows.  Pieces go straight into the
output batch, so fragments are never held.
"""

from __future__ import annotations

from bisect import bisect_left, bisect_right
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..model import SPEC, On, PeriodSpec, explicit, from_long, normalise, pairs, to_long

OPEN = 2**63 - 1
FLUSH = 65_536


class AntiGroup:
    """One key of an anti-semi-join: coalesced right periods, one moving start per left row."""

    def __init__(self, stats: dict | None = None, sorted_left: bool = False):
        self.starts: list[int] = []
        self.stops: list[int] = []
        self.low, self.sorted_left, self.stats = 0, sorted_left, stats

    def right(self, s: int, e: int) -> None:
        if self.stops and s <= self.stops[-1]:
            self.stops[-1] = max(self.stops[-1], e)
        else:
            self.starts.append(s)
            self.stops.append(e)

    def left(self, s: int, e: int) -> Iterator[tuple[int, int]]:
        i = bisect_right(self.stops, s, self.low)
        if self.sorted_left:
            self.low = i  # right periods that this start has passed are passed for good
        at, n = s, len(self.starts)
        while i < n and self.starts[i] < e:
            if self.stats is not None:
                self.stats["pairs"] += 1
            if at < self.starts[i]:
                yield at, self.starts[i]
            at = self.stops[i]
            i += 1
        if at < e:
            yield at, e


class SemiGroup(AntiGroup):
    """One key of a semi-join: every overlap of a left row with the right periods, not coalesced."""

    def right(self, s: int, e: int) -> None:
        self.starts.append(s)
        self.stops.append(e)

    def left(self, s: int, e: int) -> Iterator[tuple[int, int]]:
        for i in range(bisect_left(self.starts, e)):
            if self.stats is not None:
                self.stats["pairs"] += 1
            if self.stops[i] > s:
                yield max(s, self.starts[i]), min(e, self.stops[i])


class BagGroup:
    """One value of a duplicate-counting operator.

    Left rows come by descending stop, right rows by ascending start.  A right row that meets a left
    one keeps only what lies before that left row's start; used-up right rows leave the list.
    """

    def __init__(self, overlaps: bool, stats: dict | None = None, drop_used: bool = True, halt: bool = True):
        self.overlaps, self.stats, self.drop_used, self.halt = overlaps, stats, drop_used, halt
        self.live: list[list[int]] = []

    def right(self, s: int, e: int) -> None:
        self.live.append([s, e])

    def left(self, s: int, e: int) -> Iterator[tuple[int, int]]:
        at, used = s, False
        for r in self.live:
            if r[0] >= e and self.halt:
                break
            if self.stats is not None:
                self.stats["pairs"] += 1
            if r[1] <= at and self.drop_used:
                continue  # ends before: an earlier left start may still need it
            if at >= e:
                break
            meet = max(at, r[0])
            if self.overlaps:
                if meet < min(e, r[1]):
                    yield meet, min(e, r[1])
            elif at < min(e, r[0]):
                yield at, min(e, r[0])
            start, at = at, max(at, r[1])
            r[1] = min(start, r[1])
            used = used or r[1] <= r[0]
        if not self.overlaps and at < e:
            yield at, e
        if used and self.drop_used:
            self.live = [r for r in self.live if r[0] < r[1]]


def merge(batches: Iterator[pa.RecordBatch], new_group, keep: int, stats: dict | None = None) -> Iterator[pa.RecordBatch]:
    """Run a kernel over sorted batches of (key, side, start, stop, ``keep`` explicit columns).

    Yields batches of the explicit columns and the two new period columns.  A key may go on over any
    number of batches.
    """
    key, group = None, None
    for batch in batches:
        tokens, sides = batch.column(0).to_pylist(), batch.column(1).to_pylist()
        starts, stops = batch.column(2).to_pylist(), batch.column(3).to_pylist()
        rows, lo, hi = [], [], []

        def flush():
            taken = pa.array(rows, pa.int64())
            cols = [batch.column(4 + i).take(taken) for i in range(keep)]
            ends = pa.array(np.array(hi, np.int64), mask=np.array(hi, np.int64) == OPEN) if hi else pa.array([], pa.int64())
            names = [batch.schema.names[4 + i] for i in range(keep)]
            out = pa.RecordBatch.from_arrays([*cols, pa.array(lo, pa.int64()), ends], names=[*names, "__s", "__e"])
            rows.clear(), lo.clear(), hi.clear()
            return out

        for i, token in enumerate(tokens):
            if token != key or group is None:
                key, group = token, new_group()
            s, e = starts[i], OPEN if stops[i] is None else stops[i]
            if sides[i] == 0:
                group.right(s, e)
                if stats is not None:
                    stats["moves"] += 1
                    stats["peak_right"] = max(stats["peak_right"], len(getattr(group, "live", getattr(group, "starts", ()))))
                continue
            for a, b in group.left(s, e):
                rows.append(i)
                lo.append(a)
                hi.append(b)
                if len(rows) >= FLUSH:
                    yield flush()
        if rows:
            yield flush()


def _tagged(left: DataFrame, right: DataFrame, keys: list[tuple[str, str]], spec: PeriodSpec, left_order: str, null_safe: bool, project_right: bool = True) -> tuple[DataFrame, list[str]]:
    """Both sides in one sorted stream: ``__t`` (key), ``__side``, ``__ls``, ``__le``, explicit left columns."""
    kind = left.schema[spec.start].dataType
    cols = explicit(left, spec)
    s, e = to_long(F.col(spec.start), kind), to_long(F.col(spec.stop), kind)
    token = lambda names: F.to_json(F.struct(*[F.col(f"`{n}`").alias(f"k{i}") for i, n in enumerate(names)]))
    l = left.select(token([k for k, _ in keys]).alias("__t"), F.lit(1).alias("__side"), s.alias("__ls"), e.alias("__le"), *[F.col(f"`{c}`") for c in cols])
    if not null_safe:  # a null equals nothing: no right row carries it
        right = right.dropna(subset=[r for _, r in keys])
    none = [F.lit(None).cast(left.schema[c].dataType).alias(c) for c in cols]
    if not project_right:
        none = [F.col(f"`{c}`").cast(left.schema[c].dataType).alias(c) if c in right.columns else n for c, n in zip(cols, none, strict=True)]
    r = right.select(token([k for _, k in keys]).alias("__t"), F.lit(0).alias("__side"), s.alias("__ls"), e.alias("__le"), *none)
    first = {"start": F.col("__ls"), "stop_desc": F.when(F.col("__side") == 1, -F.coalesce("__le", F.lit(OPEN))).otherwise(F.col("__ls")), "right_only": F.when(F.col("__side") == 0, F.col("__ls"))}[left_order]
    second = {"stop_desc": F.when(F.col("__side") == 1, -F.col("__ls")).otherwise(F.coalesce("__le", F.lit(OPEN)))}.get(left_order, F.coalesce("__le", F.lit(OPEN)))
    both = l.unionAll(r).withColumns({"__o1": first, "__o2": second}).repartition("__t")
    return both.sortWithinPartitions("__t", "__side", "__o1", "__o2").drop("__o1", "__o2"), cols


def _restored(out: DataFrame, left: DataFrame, spec: PeriodSpec) -> DataFrame:
    kind = left.schema[spec.start].dataType
    new = {spec.start: from_long(F.col("__s"), kind), spec.stop: from_long(F.col("__e"), kind)}
    return out.select(*[new[c].alias(c) if c in new else F.col(f"`{c}`") for c in left.columns])


def _run(left, right, keys, spec, order, null_safe, new_group, project_right=True) -> DataFrame:
    tagged, cols = _tagged(left, right, keys, spec, order, null_safe, project_right)
    schema = tagged.select(*[F.col(f"`{c}`") for c in cols], F.col("__ls").alias("__s"), F.col("__le").alias("__e")).schema
    keep = len(cols)
    return _restored(tagged.mapInArrow(lambda batches: merge(batches, new_group, keep), schema), left, spec)


def merge_anti(left: DataFrame, right: DataFrame, on: On, spec: PeriodSpec = SPEC, null_safe: bool = False, left_time_sorted: bool = False, project_right: bool = True) -> DataFrame:
    """Anti-semi-join by sorted merge; ``left_time_sorted`` skips right periods that are already passed."""
    left, right = normalise(left, spec), normalise(right, spec)
    order = "start" if left_time_sorted else "right_only"
    return _run(left, right, pairs(on), spec, order, null_safe, lambda: AntiGroup(sorted_left=left_time_sorted), project_right)


def merge_semi(left: DataFrame, right: DataFrame, on: On, spec: PeriodSpec = SPEC, null_safe: bool = False) -> DataFrame:
    """Per-match semi-join by sorted merge."""
    left, right = normalise(left, spec), normalise(right, spec)
    return _run(left, right, pairs(on), spec, "right_only", null_safe, SemiGroup)


def merge_bag(left: DataFrame, right: DataFrame, kind: str = "difference", spec: PeriodSpec = SPEC, debug_order: str = "stop_desc", drop_used: bool = True) -> DataFrame:
    """Difference-all or intersection-all by sorted merge; the debug arguments are for ablations that must fail."""
    left, right = normalise(left, spec), normalise(right, spec)
    overlaps = kind == "intersection"
    keys = [(c, c) for c in explicit(left, spec)]
    return _run(left, right, keys, spec, debug_order, True, lambda: BagGroup(overlaps, drop_used=drop_used, halt=drop_used))


def cogroup_anti(left: DataFrame, right: DataFrame, on: On, spec: PeriodSpec = SPEC, null_safe: bool = False) -> DataFrame:
    """Anti-semi-join over hashed groups: each key's right rows are sorted inside its group, an extra pass.

    A key's rows of both sides are in memory together; the merge strategy only holds its right ones.
    """
    left, right = normalise(left, spec), normalise(right, spec)
    keys = pairs(on)
    kind = left.schema[spec.start].dataType
    s, e = to_long(F.col(spec.start), kind).alias("__ls"), F.coalesce(to_long(F.col(spec.stop), kind), F.lit(OPEN)).alias("__le")
    cols = explicit(left, spec)
    l = left.select(*[F.col(f"`{a}`").alias(f"__k{i}") for i, (a, _) in enumerate(keys)], s, e, *[F.col(f"`{c}`") for c in cols])
    r = (right if null_safe else right.dropna(subset=[b for _, b in keys])).select(*[F.col(f"`{b}`").alias(f"__k{i}") for i, (_, b) in enumerate(keys)], s, e)
    names = [f"__k{i}" for i in range(len(keys))]
    ends = [T.StructField(c, T.LongType()) for c in ("__s", "__e")]  # an open end is null again
    schema = T.StructType([*(left.schema[c] for c in cols), *ends])

    def work(a: pa.Table, b: pa.Table) -> pa.Table:
        group, rows, lo, hi = AntiGroup(), [], [], []
        for p in sorted(zip(b.column("__ls").to_pylist(), b.column("__le").to_pylist(), strict=True)):
            group.right(*p)
        for i, (x, y) in enumerate(zip(a.column("__ls").to_pylist(), a.column("__le").to_pylist(), strict=True)):
            for p, q in group.left(x, y):
                rows.append(i)
                lo.append(p)
                hi.append(None if q == OPEN else q)
        taken = a.select(cols).take(pa.array(rows, pa.int64()))
        return taken.append_column("__s", pa.array(lo, pa.int64())).append_column("__e", pa.array(hi, pa.int64()))

    return _restored(l.groupBy(*names).cogroup(r.groupBy(*names)).applyInArrow(work, schema), left, spec)


def sort_left(df: DataFrame, keys: list[str], order: str = "stop_desc", spec: PeriodSpec = SPEC) -> DataFrame:
    """The left order of a kernel: by key, then by descending stop (open ends first), by start, or by key alone."""
    s, e = spec.columns
    by = {"stop_desc": [F.col(e).desc_nulls_first(), F.col(s).desc()], "start": [F.col(s).asc()], "none": []}[order]
    return df.repartition(*[F.col(f"`{k}`") for k in keys]).sortWithinPartitions(*keys, *by)


def sort_right(df: DataFrame, keys: list[str], spec: PeriodSpec = SPEC) -> DataFrame:
    """The right order of every kernel: by key, then by ascending start and stop."""
    s, e = spec.columns
    return df.repartition(*[F.col(f"`{k}`") for k in keys]).sortWithinPartitions(*keys, F.col(s).asc(), F.col(e).asc_nulls_last())


def kernel_stats(left: DataFrame, right: DataFrame, on: On | None, op: str = "anti", spec: PeriodSpec = SPEC) -> DataFrame:
    """Counters of a kernel run, one row per partition: ``pairs, moves, peak_right, rows_out``."""
    left, right = normalise(left, spec), normalise(right, spec)
    keys = pairs(on) if on is not None else [(c, c) for c in explicit(left, spec)]
    tagged, cols = _tagged(left, right, keys, spec, "right_only" if op in ("anti", "semi") else "stop_desc", on is None)
    keep = len(cols)

    def count(batches):
        stats = {"pairs": 0, "moves": 0, "peak_right": 0}
        new = {"anti": lambda: AntiGroup(stats), "semi": lambda: SemiGroup(stats), "difference": lambda: BagGroup(False, stats), "intersection": lambda: BagGroup(True, stats)}[op]
        out = sum(b.num_rows for b in merge(batches, new, keep, stats))
        yield pa.RecordBatch.from_pydict({**{k: [v] for k, v in stats.items()}, "rows_out": [out]})

    return tagged.mapInArrow(count, "pairs long, moves long, peak_right long, rows_out long")
