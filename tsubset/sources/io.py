"""Reading and writing valid-time relations."""

from __future__ import annotations

from collections.abc import Sequence
from typing import Any

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..model import SPEC, PeriodSpec, normalise


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given Parquet tables."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_periods(spark: SparkSession, path: str, fmt: str = "parquet", spec: PeriodSpec = SPEC, schema: str | T.StructType | None = None, on_invalid: str = "drop", **options: Any) -> DataFrame:
    """A relation from Parquet, ORC, CSV, JSON, JDBC or a catalog table; text formats need a schema."""
    if fmt in ("csv", "json") and schema is None:
        raise ValueError(f"{fmt}: give a schema; inferring one reads the data twice")
    if fmt == "table":
        df = spark.table(path)
    else:
        reader = spark.read.format(fmt).options(**options)
        reader = reader.schema(schema) if schema is not None else reader
        df = reader.load() if fmt == "jdbc" else reader.load(path)
    return normalise(df, spec, on_invalid)


def inline(spark: SparkSession, rows: Sequence[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(list(rows), schema)


def write_periods(df: DataFrame, path: str, fmt: str = "parquet", spec: PeriodSpec = SPEC, by_month: bool = False, mode: str = "errorifexists", **options: Any) -> None:
    """Open ends stay null.  ``by_month`` partitions by the month of the start, so that a window of
    interest prunes directories above its end (long periods start early, so not below its start)."""
    out = df.withColumn("vs_month", F.date_format(spec.start, "yyyy-MM")) if by_month else df
    writer = out.write.format(fmt).mode(mode).options(**options)
    (writer.partitionBy("vs_month") if by_month else writer).save(path)


def write_ordered(df: DataFrame, table: str, key: str, buckets: int, spec: PeriodSpec = SPEC, mode: str = "overwrite") -> None:
    """Bucketed by key and sorted by start within buckets: later operators on the key need no exchange."""
    df.write.mode(mode).bucketBy(buckets, key).sortBy(key, spec.start).saveAsTable(table)


def scan_window(df: DataFrame, lo: Any, hi: Any, spec: PeriodSpec = SPEC) -> DataFrame:
    """Rows that meet [lo, hi): both comparisons reach the Parquet scan."""
    s, e = spec.columns
    return df.where((F.col(s) < F.lit(hi)) & (F.col(e).isNull() | (F.col(e) > F.lit(lo))))
