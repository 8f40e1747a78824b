"""User-defined surfaces: pandas functions that check native ones, and table functions over kernels."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

_LONG = T.LongType()
_PERIOD = T.StructType([T.StructField("vs", _LONG), T.StructField("ve", _LONG)])
_ROW = T.StructType([T.StructField(c, _LONG) for c in ("k", "vs", "ve")])


@F.pandas_udf(T.ArrayType(_PERIOD))
def minus_arrow(a: pd.Series, b: pd.Series, c: pd.Series, d: pd.Series) -> pd.Series:
    """[a, b) without [c, d) over whole-number times; a reference for the native form."""

    def one(s, e, x, y):
        if y <= s or e <= x:
            return [{"vs": s, "ve": e}]
        return [{"vs": p, "ve": q} for p, q in ((s, min(e, x)), (max(s, y), e)) if p < q]

    return pd.Series([one(*map(int, v)) for v in zip(a, b, c, d, strict=True)])


@F.pandas_udf(_LONG)
def covered(vs: pd.Series, ve: pd.Series) -> int:
    """Grouped aggregate: instants covered by a group's periods, each once."""
    total, end = 0, None
    for s, e in sorted(zip(vs, ve, strict=True)):
        s = s if end is None else max(s, end)
        if e > s:
            total += e - s
        end = e if end is None else max(end, e)
    return int(total)


@F.udtf(returnType=_ROW)
class SequencedAnti:
    """TABLE(k, side, vs, ve) PARTITION BY k ORDER BY (side, vs): right rows are side 0, left rows side 1."""

    def __init__(self):
        self.starts, self.stops = [], []

    def eval(self, row):
        k, side, s, e = row["k"], row["side"], row["vs"], row["ve"]
        if side == 0:
            if self.stops and s <= self.stops[-1]:
                self.stops[-1] = max(self.stops[-1], e)
            else:
                self.starts.append(s)
                self.stops.append(e)
            return
        at = s
        for x, y in zip(self.starts, self.stops, strict=True):
            if x >= e:
                break
            if y <= at:
                continue
            if at < x:
                yield k, at, x
            at = max(at, y)
        if at < e:
            yield k, at, e


def register(spark: SparkSession) -> None:
    spark.udf.register("minus_arrow", minus_arrow)
    spark.udtf.register("sequenced_anti", SequencedAnti)
