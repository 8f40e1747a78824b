"""Valid-time relations: a DataFrame plus the names of its half-open period columns.

An open end is a null stop.  Output of semi, anti, difference and intersection has the left columns in
left order with the two period columns overwritten.
"""

from __future__ import annotations

import tempfile
from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

On = str | Sequence[str | tuple[str, str]]


@dataclass(frozen=True)
class PeriodSpec:
    """Names of the start and stop columns."""

    start: str = "vs"
    stop: str = "ve"

    @property
    def columns(self) -> tuple[str, str]:
        return self.start, self.stop


SPEC = PeriodSpec()


def pairs(on: On) -> list[tuple[str, str]]:
    """Join attributes as (left, right) names."""
    return [(k, k) if isinstance(k, str) else tuple(k) for k in ([on] if isinstance(on, str) else on)]


def explicit(df: DataFrame, spec: PeriodSpec = SPEC) -> list[str]:
    """All columns but the period's."""
    return [c for c in df.columns if c not in spec.columns]


def valid(spec: PeriodSpec = SPEC) -> Column:
    """True for rows that carry at least one instant."""
    s, e = F.col(spec.start), F.col(spec.stop)
    return s.isNotNull() & (e.isNull() | (s < e))


def normalise(df: DataFrame, spec: PeriodSpec = SPEC, on_invalid: str = "drop") -> DataFrame:
    """Deal with null starts and with empty or inverted periods.

    ``drop`` leaves them out, ``fail`` raises when one is met at run time, ``quarantine`` keeps all rows
    and adds a flag ``invalid``.
    """
    bad = ~F.coalesce(valid(spec), F.lit(False))
    if on_invalid == "drop":
        return df.where(~bad)
    if on_invalid == "quarantine":
        return df.withColumn("invalid", bad)
    if on_invalid == "fail":
        said = F.raise_error(F.concat(F.lit("invalid period: "), F.to_json(F.struct(*spec.columns))))
        return df.where(F.when(bad, said.cast("boolean")).otherwise(F.lit(True)))
    raise ValueError(f"on_invalid: {on_invalid}")


def normal_maps(df: DataFrame) -> DataFrame:
    """Map columns as sorted entry arrays, which can be compared, grouped and used in set operations."""
    maps = {f.name: F.array_sort(F.map_entries(f.name)) for f in df.schema if isinstance(f.dataType, T.MapType)}
    return df.withColumns(maps) if maps else df


def restore_maps(df: DataFrame, like: DataFrame) -> DataFrame:
    """The inverse of ``normal_maps`` for the map columns of ``like``."""
    maps = {f.name: F.map_from_entries(f.name) for f in like.schema if isinstance(f.dataType, T.MapType)}
    return df.withColumns(maps) if maps else df


def same_shape(left: DataFrame, right: DataFrame, spec: PeriodSpec = SPEC) -> DataFrame:
    """``right`` with the column names of ``left``, by position; raises unless union-compatible."""
    if len(left.columns) != len(right.columns):
        raise ValueError(f"operands have {len(left.columns)} and {len(right.columns)} columns")
    types = {f.name: f.dataType for f in left.schema}
    out = right.toDF(*left.columns)
    for f in out.schema:
        if f.name in spec.columns and f.dataType != types[f.name]:
            raise ValueError(f"period column {f.name}: {types[f.name].simpleString()} and {f.dataType.simpleString()}")
    return out.select(*[F.col(f"`{c}`").cast(types[c]) for c in left.columns])


def to_long(column: Column, kind: T.DataType) -> Column:
    """A time as a whole number of its granules since its epoch."""
    if isinstance(kind, T.TimestampNTZType):
        return F.timestamp_diff("MICROSECOND", F.expr("timestamp_ntz'1970-01-01 00:00:00'"), column)
    if isinstance(kind, T.TimestampType):
        return F.unix_micros(column)
    if isinstance(kind, T.DateType):
        return F.datediff(column, F.lit("1970-01-01").cast("date")).cast("long")
    return column.cast("long")


def from_long(column: Column, kind: T.DataType) -> Column:
    """The inverse of ``to_long``."""
    if isinstance(kind, T.TimestampNTZType):
        return F.timestamp_add("MICROSECOND", column, F.expr("timestamp_ntz'1970-01-01 00:00:00'"))
    if isinstance(kind, T.TimestampType):
        return F.timestamp_micros(column)
    if isinstance(kind, T.DateType):
        return F.date_add(F.lit("1970-01-01").cast("date"), column.cast("int"))
    return column.cast(kind)


def shared_dir(spark: SparkSession) -> str:
    """The session's shared folder, which the cluster names in ``spark.checkpoint.dir``.

    Only a session whose executors live in the driver's process may go without: it gets a folder of its own.
    """
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        named = sc.getConf().get("spark.checkpoint.dir")
        if not named and not sc.master.startswith("local"):
            raise ValueError("name a folder that all executors share in spark.checkpoint.dir")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="checkpoint-"))
    return sc.getCheckpointDir()


def removed(spark: SparkSession, path: str) -> None:
    """Delete a table or folder that nothing reads any more."""
    sc = spark.sparkContext
    p = sc._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(sc._jsc.hadoopConfiguration()).delete(p, True)


def checkpointed(df: DataFrame) -> DataFrame:
    """Written once to the shared folder, which cuts the lineage there."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)
