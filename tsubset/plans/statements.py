"""Statements: current, sequenced and non-sequenced, as one small structure that plans are made from.

Own syntax, one operator per statement::

    SEQUENCED left EXCEPT ALL right PERIOD (vs, ve)
    SEQUENCED left ANTI JOIN right ON k, a = b PERIOD (vs, ve)
    CURRENT '2024-01-05' left SEMI JOIN right ON k PERIOD (vs, ve)
    NONSEQUENCED left SEMI JOIN right ON k PERIOD (vs, ve)

``left`` and ``right`` are names of views or queries in parentheses.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import PeriodSpec
from ..operators import nontemporal as nt
from ..operators.anti import seq_anti
from ..operators.bag import seq_difference_all, seq_intersection_all
from ..operators.coalesce import timeslice
from ..operators.semi import seq_join, seq_semi
from ..operators.setops import seq_difference, seq_intersection, seq_union, seq_union_all

OPERATORS = ("EXCEPT ALL", "EXCEPT", "INTERSECT ALL", "INTERSECT", "UNION ALL", "UNION", "SEMI JOIN", "ANTI JOIN", "JOIN")


@dataclass(frozen=True)
class OpSpec:
    """What a statement asks for."""

    kind: str
    op: str
    left: str
    right: str
    on: tuple[tuple[str, str], ...] = ()
    period: PeriodSpec = PeriodSpec()
    now: str | None = None
    via: str = "direct"


_FORM = re.compile(
    r"^\s*(?P<kind>CURRENT\s+'(?P<now>[^']*)'|SEQUENCED|NONSEQUENCED)\s+(?P<left>\w+|\(.*?\))\s+(?P<op>"
    + "|".join(o.replace(" ", r"\s+") for o in OPERATORS)
    + r")\s+(?P<right>\w+|\(.*?\))(\s+ON\s+(?P<on>.*?))?\s+PERIOD\s*\(\s*(?P<vs>\w+)\s*,\s*(?P<ve>\w+)\s*\)\s*;?\s*$",
    re.IGNORECASE | re.DOTALL,
)


def parse(text: str) -> OpSpec:
    m = _FORM.match(text)
    if not m:
        raise ValueError(f"not a statement: {text}")
    on = tuple(tuple(x.strip() for x in part.split("=")) if "=" in part else (part.strip(), part.strip()) for part in (m["on"] or "").split(",") if part.strip())
    op = " ".join(m["op"].upper().split())
    if op.endswith("JOIN") and not on:
        raise ValueError(f"{op} needs ON")
    return OpSpec(m["kind"].split()[0].lower(), op, m["left"], m["right"], on, PeriodSpec(m["vs"], m["ve"]), m["now"])


def rewrite(spec: OpSpec) -> OpSpec:
    """Identities that save work: an intersection composed of two differences is computed directly."""
    return replace(spec, via="direct") if spec.op == "INTERSECT ALL" else spec


def _ordinary(spec: OpSpec, left: DataFrame, right: DataFrame) -> DataFrame:
    on = list(spec.on)
    if spec.op == "JOIN":
        cond = [left[l] == right[r] for l, r in on]
        return left.join(right, cond)
    f = {"SEMI JOIN": lambda: nt.semi(left, right, on), "ANTI JOIN": lambda: nt.anti(left, right, on), "EXCEPT": lambda: nt.difference(left, right), "EXCEPT ALL": lambda: nt.difference_all(left, right), "INTERSECT": lambda: nt.intersection(left, right), "INTERSECT ALL": lambda: nt.intersection_all(left, right), "UNION": lambda: left.union(right).distinct(), "UNION ALL": lambda: left.union(right)}
    return f[spec.op]()


def plan(spec: OpSpec, left: DataFrame, right: DataFrame) -> DataFrame:
    """The DataFrame of a statement over two relations."""
    spec, p, on = rewrite(spec), spec.period, list(spec.on)
    if spec.kind == "nonsequenced":  # periods are columns like any other
        return _ordinary(spec, left, right)
    if spec.kind == "current":
        now = F.lit(spec.now).cast(left.schema[p.start].dataType)
        return _ordinary(spec, timeslice(left, now, p), timeslice(right, now, p))
    f = {
        "SEMI JOIN": lambda: seq_semi(left, right, on, "snapshot", p),
        "ANTI JOIN": lambda: seq_anti(left, right, on, spec=p),
        "JOIN": lambda: seq_join(left, right, on, p),
        "EXCEPT": lambda: seq_difference(left, right, spec=p),
        "EXCEPT ALL": lambda: seq_difference_all(left, right, form="rows", spec=p),
        "INTERSECT": lambda: seq_intersection(left, right, spec=p),
        "INTERSECT ALL": lambda: seq_intersection_all(left, right, spec.via, form="rows", spec=p),
        "UNION": lambda: seq_union(left, right, p),
        "UNION ALL": lambda: seq_union_all(left, right, p),
    }
    return f[spec.op]()


def statement(spark: SparkSession, text: str) -> DataFrame:
    """Parse, resolve both operands in the session, and plan."""
    spec = parse(text)
    source = lambda x: spark.sql(x[1:-1]) if x.startswith("(") else spark.table(x)
    return plan(spec, source(spec.left), source(spec.right))
