"""What the operators share: table access, checkpoints in the shared folder, small column helpers."""

from __future__ import annotations

import gc
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import checkpointed, removed, shared_dir

#: Upper bound of an Arrow batch that is handed to Python, so that long texts never pile up.
BATCH_BYTES = 8 << 20

#: The ASCII letters that contracts fold, and the white space that parts words.
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = "abcdefghijklmnopqrstuvwxyz"
WORD = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def bound_batches(spark: SparkSession) -> None:
    """Limit Arrow batches by bytes; a smaller limit that the session already has stays."""
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    try:
        now = int(spark.conf.get(key))
    except (TypeError, ValueError):
        now = 0
    if now <= 0 or now > BATCH_BYTES:
        spark.conf.set(key, str(BATCH_BYTES))


class Scratch:
    """Compressed Parquet tables of one run in the shared folder; each is deleted once nothing reads it."""

    def __init__(self, spark: SparkSession):
        self.spark, self.top, self.paths = spark, f"{shared_dir(spark)}/tables-{uuid.uuid4().hex}", {}

    def write(self, df: DataFrame, *partitions: str) -> DataFrame:
        path = f"{self.top}/{len(self.paths)}"
        (df.write.partitionBy(*partitions) if partitions else df.write).parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        self.paths[id(out)] = (out, path)  # keeps ``out`` alive, so that its id stays its own
        return out

    def drop(self, *tables: DataFrame) -> None:
        """Delete tables of this run; whatever was built on them must have been written since."""
        for t in tables:
            removed(self.spark, self.paths[id(t)][1])

    def keep(self, *tables: DataFrame) -> None:
        """Delete all tables of this run but these."""
        stay = {id(t) for t in tables}
        self.drop(*[t for k, (t, _) in self.paths.items() if k not in stay])

    def free(self) -> None:
        """Let Spark's cleaner delete the shuffle files of plans that have gone: it learns of them when the driver collects."""
        gc.collect()
        self.spark.sparkContext._jvm.System.gc()


def written(df: DataFrame) -> DataFrame:
    """``df`` as a compressed Parquet table in the shared folder, for results that stay."""
    return Scratch(df.sparkSession).write(df)


def fold_ascii(text: Column) -> Column:
    """Lower-case A-Z and nothing else."""
    return F.translate(text, UPPER, LOWER)


def n_words(text: Column) -> Column:
    """Number of runs of anything but the six ASCII white-space characters; null counts as none."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


__all__ = ["Scratch", "bound_batches", "checkpointed", "fold_ascii", "n_words", "removed", "shared_dir", "table", "written"]
