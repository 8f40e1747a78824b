"""What the operators are compared with: plain joins, SQL rewrites, nested loops.

Rewrites identify left rows by an id that is written once, since they read the left side several times.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.periods import before_stop
from ..model import SPEC, On, PeriodSpec, checkpointed, explicit, normalise, pairs
from ..operators.coalesce import gaps
from ..operators.semi import cut_to, key_match, overlap, renamed_right


def plain_join(left: DataFrame, right: DataFrame, on: On, how: str = "inner", spec: PeriodSpec = SPEC, hint: str | None = None) -> DataFrame:
    """One conventional equi join without any test of periods: left columns, then the right period."""
    r = renamed_right(right, on, spec)
    r = r.hint(hint) if hint else r
    joined = left.join(r, key_match(left, on), how)
    return joined.select(*[left[c] for c in left.columns], F.col("__rs").alias("r_vs"), F.col("__re").alias("r_ve")) if how not in ("left_semi", "left_anti") else joined


def sql_semi(left: DataFrame, right: DataFrame, on: On, form: str = "minmax", spec: PeriodSpec = SPEC) -> DataFrame:
    """Semi-join as SQL says it: one join with the later start and earlier stop, or a union over how two periods can overlap."""
    left, right = normalise(left, spec), normalise(right, spec)
    joined = left.join(renamed_right(right, on, spec), key_match(left, on))
    s, e, rs, re = left[spec.start], left[spec.stop], F.col("__rs"), F.col("__re")
    if form == "minmax":
        return joined.where(overlap(left, spec)).select(*cut_to(left, spec))
    starts_first = (s <= rs) & before_stop(rs, e)
    inside = (rs < s) & before_stop(s, re)
    right_ends = re.isNotNull() & (e.isNull() | (re <= e))
    left_ends = e.isNotNull() & (re.isNull() | (e < re))
    open_end = e.isNull() & re.isNull()

    def case(when: Column, vs: Column, ve: Column) -> DataFrame:
        new = {spec.start: vs, spec.stop: ve}
        return joined.where(when).select(*[new[c].alias(c) if c in new else left[c] for c in left.columns])

    out = case(starts_first & right_ends, rs, re)
    for when, vs, ve in ((starts_first & (left_ends | open_end), rs, e), (inside & right_ends, s, re), (inside & (left_ends | open_end), s, e)):
        out = out.unionAll(case(when, vs, ve))
    return out


def _with_id(left: DataFrame) -> DataFrame:
    return checkpointed(left.withColumn("__id", F.monotonically_increasing_id()))


def _keyed(right: DataFrame, on: On, spec: PeriodSpec, mark: str) -> DataFrame:
    """The right side once more, under names of its own."""
    keys = [F.col(f"`{r}`").alias(f"__{mark}k{i}") for i, (_, r) in enumerate(pairs(on))]
    return right.select(*keys, F.col(spec.start).alias(f"__{mark}s"), F.col(spec.stop).alias(f"__{mark}e"))


def _match(on: On, mark: str, null_safe: bool = False) -> Column:
    out = F.lit(True)
    for i, (l, _) in enumerate(pairs(on)):
        a, b = F.col(f"`{l}`"), F.col(f"__{mark}k{i}")
        out = out & (a.eqNullSafe(b) if null_safe else a == b)
    return out


def sql_anti(left: DataFrame, right: DataFrame, on: On, spec: PeriodSpec = SPEC, null_safe: bool = False) -> DataFrame:
    """Anti-semi-join by candidate starts: left starts and right stops, less covered ones, each up to the next right start."""
    left, right = normalise(left, spec), normalise(right, spec)
    s, e = spec.columns
    l = _with_id(left)
    a, b, c = (_keyed(right, on, spec, m) for m in "abc")
    inside = (F.col("__ae") > F.col(s)) & before_stop(F.col("__ae"), F.col(e))
    starts = l.withColumn("__p", F.col(s)).unionAll(l.join(a, _match(on, "a", null_safe) & inside).select(*l.columns, F.col("__ae").alias("__p"))).distinct()
    free = starts.join(b, _match(on, "b", null_safe) & (F.col("__bs") <= F.col("__p")) & before_stop(F.col("__p"), F.col("__be")), "left_anti")
    later = free.join(c, _match(on, "c", null_safe) & (F.col("__cs") > F.col("__p")) & before_stop(F.col("__cs"), F.col(e)), "left")
    ends = later.groupBy(*l.columns, "__p").agg(F.min("__cs").alias("__n"))
    new = {s: F.col("__p"), e: F.least(e, "__n")}
    return ends.select(*[new[x].alias(x) if x in new else F.col(f"`{x}`") for x in left.columns])


def sql_anti_cases(left: DataFrame, right: DataFrame, on: On, spec: PeriodSpec = SPEC, null_safe: bool = False) -> DataFrame:
    """Anti-semi-join as a union of the four ways a piece can be bounded, each kept if nothing lies inside it."""
    left, right = normalise(left, spec), normalise(right, spec)
    s, e = spec.columns
    l = _with_id(left)
    a, b, c = (_keyed(right, on, spec, m) for m in "abc")
    stop_inside = (F.col("__ae") > F.col(s)) & before_stop(F.col("__ae"), F.col(e))
    start_inside = (F.col("__bs") > F.col(s)) & before_stop(F.col("__bs"), F.col(e))
    base = [F.col(f"`{x}`") for x in l.columns]
    by_left = l.select(*base, F.col(s).alias("__p"), F.col(e).alias("__q"))
    to_right = l.join(b, _match(on, "b", null_safe) & start_inside).select(*base, F.col(s).alias("__p"), F.col("__bs").alias("__q"))
    from_right = l.join(a, _match(on, "a", null_safe) & stop_inside).select(*base, F.col("__ae").alias("__p"), F.col(e).alias("__q"))
    between = l.join(a, _match(on, "a", null_safe) & stop_inside).join(b, _match(on, "b", null_safe) & start_inside & (F.col("__ae") < F.col("__bs")))
    between = between.select(*base, F.col("__ae").alias("__p"), F.col("__bs").alias("__q"))
    pieces = by_left.unionAll(to_right).unionAll(from_right).unionAll(between).distinct()
    empty = pieces.join(c, _match(on, "c", null_safe) & before_stop(F.col("__p"), F.col("__ce")) & (F.col("__q").isNull() | (F.col("__cs") < F.col("__q"))), "left_anti")
    new = {s: F.col("__p"), e: F.col("__q")}
    return empty.select(*[new[x].alias(x) if x in new else F.col(f"`{x}`") for x in left.columns])


def sql_bag_changes(left: DataFrame, right: DataFrame, count: str, spec: PeriodSpec = SPEC) -> DataFrame:
    """Changes of ``count`` by two range joins from all endpoints to both sides."""
    by = explicit(left, spec)
    s, e = spec.columns
    ends = F.array(F.col(s), F.col(e))
    points = left.select(*by, F.explode(ends).alias("t")).unionAll(right.select(*by, F.explode(ends).alias("t"))).where("t IS NOT NULL").distinct()

    def counted(side: DataFrame, name: str) -> DataFrame:
        r = side.select(*[F.col(f"`{c}`").alias(f"__j{i}") for i, c in enumerate(by)], F.col(s).alias("__js"), F.col(e).alias("__je"))
        here = (F.col("__js") <= F.col("t")) & before_stop(F.col("t"), F.col("__je"))
        for i, c in enumerate(by):
            here = here & points[c].eqNullSafe(F.col(f"__j{i}"))
        return points.join(r, here, "left").groupBy(*by, "t").agg(F.count("__js").alias(name))

    a, b = counted(left, "a"), counted(right, "b").select(*[F.col(f"`{c}`").alias(f"__b{i}") for i, c in enumerate(by)], F.col("t").alias("__bt"), "b")
    same = F.col("t") == F.col("__bt")
    for i, c in enumerate(by):
        same = same & a[c].eqNullSafe(F.col(f"__b{i}"))
    m = a.join(b, same).select(*by, "t", F.expr(count).cast("long").alias("m"))
    order = Window.partitionBy(*by).orderBy("t")
    return m.withColumn("p", F.coalesce(F.lag("m").over(order), F.lit(0).cast("long"))).where("m <> p")


def nested_key(left: DataFrame, on: On, null_safe: bool = False) -> Column:
    """Key equality in a form that no equi join can use."""
    out = F.lit(True)
    for i, (l, _) in enumerate(pairs(on)):
        a, b = left[l], F.col(f"__k{i}")
        same = (a <= b) & (a >= b)
        out = out & (same | (a.isNull() & b.isNull()) if null_safe else same)
    return out


#: Right rows that a block of a nested loop holds on average.
BLOCK_ROWS = 64


def blocked(left: DataFrame, right: DataFrame, on: On, null_safe: bool = False) -> tuple[DataFrame, DataFrame]:
    """Both sides with the block of their keys, ``__lb`` and ``__rb``; equal keys share a block.

    There are as many blocks as keep them at ``BLOCK_ROWS`` right rows, so that the pairs tested grow with the left
    side and not with the product.  Keys are hashed as the type they are compared in.
    """
    blocks = max(1, -(-right.count() // BLOCK_ROWS))

    def block(df: DataFrame, names: list[str]) -> Column:
        same = [F.col(f"`{n}`").cast(t) for n, t in zip(names, kinds, strict=True)]
        known = F.lit(True)
        for c in same:
            known = known & c.isNotNull()
        dealt = F.pmod(F.xxhash64(F.lit(0), *same), F.lit(blocks))
        return dealt if null_safe else F.when(known, dealt)

    mine, theirs = [l for l, _ in pairs(on)], [f"__k{i}" for i in range(len(pairs(on)))]
    kinds = [f.dataType for f in left.select(*[F.col(f"`{c}`") for c in mine]).unionAll(right.select(*theirs)).schema]
    return left.withColumn("__lb", block(left, mine)), right.withColumn("__rb", block(right, theirs))


def nested_semi(left: DataFrame, right: DataFrame, on: On, spec: PeriodSpec = SPEC) -> DataFrame:
    """Nested loops, one per block of keys: every pair within a block is tested."""
    left, right = normalise(left, spec), normalise(right, spec)
    l, r = blocked(left, renamed_right(right, on, spec), on)
    return l.join(r, (F.col("__lb") == F.col("__rb")) & nested_key(l, on) & overlap(l, spec)).select(*cut_to(left, spec))


def nested_anti(left: DataFrame, right: DataFrame, on: On, spec: PeriodSpec = SPEC, null_safe: bool = False) -> DataFrame:
    """Nested loops over the right side's gaps, one per block of keys."""
    left, right = normalise(left, spec), normalise(right, spec)
    keys = [f"__k{i}" for i in range(len(pairs(on)))]
    r = renamed_right(right, on, spec)
    r = r if null_safe else r.dropna(subset=keys)
    g = gaps(r, keys, PeriodSpec("__rs", "__re")).withColumn("__some", F.lit(True))
    l, g = blocked(left, g, on, null_safe)
    joined = l.join(g, (F.col("__lb") == F.col("__rb")) & nested_key(l, on, null_safe), "left")
    return joined.where(F.col("__some").isNull() | overlap(l, spec, "g_vs", "g_ve")).select(*cut_to(left, spec, "g_vs", "g_ve"))


def _same(left: DataFrame, right: DataFrame) -> tuple[DataFrame, Column]:
    r = right.select(*[F.col(f"`{c}`").alias(f"__v{i}") for i, c in enumerate(right.columns)])
    same = F.lit(True)
    for i, c in enumerate(left.columns):
        same = same & left[c].eqNullSafe(F.col(f"__v{i}"))
    return r, same


def sql_except(left: DataFrame, right: DataFrame) -> DataFrame:
    """EXCEPT by NOT EXISTS."""
    r, same = _same(left, right)
    return left.join(r, same, "left_anti").distinct()


def sql_intersect(left: DataFrame, right: DataFrame) -> DataFrame:
    """INTERSECT by EXISTS."""
    r, same = _same(left, right)
    return left.join(r, same, "left_semi").distinct()


def _numbered(df: DataFrame) -> DataFrame:
    return df.withColumn("__rn", F.row_number().over(Window.partitionBy(*df.columns).orderBy(F.lit(1))))


def sql_except_all(left: DataFrame, right: DataFrame) -> DataFrame:
    """EXCEPT ALL by pairing the n-th copy of a value on each side."""
    l = _numbered(left)
    r, same = _same(l, _numbered(right))
    return l.join(r, same, "left_anti").drop("__rn")


def sql_intersect_all(left: DataFrame, right: DataFrame) -> DataFrame:
    """INTERSECT ALL by the same pairing."""
    l = _numbered(left)
    r, same = _same(l, _numbered(right))
    return l.join(r, same, "left_semi").drop("__rn")
