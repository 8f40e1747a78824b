"""Sequenced operators over streams.  A row's event time is its start."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..model import removed, shared_dir
from ..operators.nontemporal import anti


def event_stream(spark: SparkSession, sf_dir: str, name: str = "events", files_per_batch: int = 1) -> DataFrame:
    """A given Parquet table as a file stream; event times as timestamps, which watermarks need."""
    schema = spark.read.parquet(f"{sf_dir}/{name}.parquet").schema
    df = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).option("pathGlobFilter", f"{name}.parquet").parquet(sf_dir)
    return df.withColumn("ts", F.col("ts").cast("timestamp"))


def with_lateness(df: DataFrame, delay: str, column: str = "ts") -> DataFrame:
    """Rows later than ``delay`` behind the newest are dropped by stateful operators."""
    return df.withWatermark(column, delay)


def stream_counts(df: DataFrame, kind: str, by: str, column: str = "ts", size: str = "1 hour", step: str = "30 minutes") -> DataFrame:
    """Counts per tumbling, sliding or session window."""
    w = {"tumbling": lambda: F.window(column, size), "sliding": lambda: F.window(column, size, step), "session": lambda: F.session_window(column, size)}[kind]()
    return df.groupBy(w.alias("w"), by).agg(F.count(F.lit(1)).alias("n")).select(by, F.col("w.start").alias("vs"), F.col("w.end").alias("ve"), "n")


def stream_dedup(df: DataFrame, keys: list[str]) -> DataFrame:
    return df.dropDuplicatesWithinWatermark(keys)


def stream_semi(left: DataFrame, right: DataFrame, on: str, bound: str) -> DataFrame:
    """Left rows that some right row of the key follows within ``bound``; both need watermarks on ``ts``."""
    r = right.select(F.col(on).alias("__k"), F.col("ts").alias("__ts"))
    near = (F.col("__ts") >= F.col("ts")) & (F.col("__ts") <= F.col("ts") + F.expr(f"interval {bound}"))
    return left.join(r, (left[on] == F.col("__k")) & near, "left_semi")


def stream_fk(child: DataFrame, parent: DataFrame, on: str) -> DataFrame:
    """Child stream rows without a parent in a static table."""
    return anti(child, parent, on)


_ROW = "k string, id long, vs timestamp, ve timestamp"


def _pieces(s: int, e: int, right: list[tuple[int, int]]) -> Iterator[tuple[int, int]]:
    at = s
    for x, y in right:
        if x >= e:
            break
        if y <= at:
            continue
        if at < x:
            yield at, x
        at = max(at, y)
    if at < e:
        yield at, e


def anti_step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    """State of a key: its right periods (coalesced) and the left rows that are not final.

    A left row is final once the watermark has reached its stop: no right row that starts before it can
    still come in time.  Right periods that end before the watermark and before every waiting left row
    are forgotten.
    """
    right, waiting = state.get if state.exists else ([], [])
    right, waiting = [tuple(x) for x in right], [tuple(x) for x in waiting]
    if not state.hasTimedOut:
        for f in frames:
            for side, i, s, e in zip(f["side"], f["id"], f["vs"], f["ve"], strict=True):
                p = (int(pd.Timestamp(s).value // 1000), int(pd.Timestamp(e).value // 1000))
                right.append(p) if side == 0 else waiting.append((int(i), *p))
    merged: list[tuple[int, int]] = []
    for s, e in sorted(right):
        if merged and s <= merged[-1][1]:
            merged[-1] = (merged[-1][0], max(merged[-1][1], e))
        else:
            merged.append((s, e))
    mark = state.getCurrentWatermarkMs() * 1000
    done = [w for w in waiting if w[2] <= mark]
    waiting = [w for w in waiting if w[2] > mark]
    horizon = min([mark, *(w[1] for w in waiting)])
    merged = [p for p in merged if p[1] > horizon]
    final = sorted(merged + [p for p in _coalesced(right) if p[1] <= horizon])
    out = [(key[0], i, a, b) for i, s, e in done for a, b in _pieces(s, e, final)]
    if merged or waiting:
        state.update(([list(p) for p in merged], [list(w) for w in waiting]))
        state.setTimeoutTimestamp(max(min([*(w[2] for w in waiting), *(p[1] for p in merged)]) // 1000, mark // 1000) + 1)
    elif state.exists:
        state.remove()
    cols = pd.DataFrame(out, columns=["k", "id", "vs", "ve"])
    cols["vs"], cols["ve"] = pd.to_datetime(cols["vs"], unit="us"), pd.to_datetime(cols["ve"], unit="us")
    yield cols


def _coalesced(periods: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for s, e in sorted(periods):
        if out and s <= out[-1][1]:
            out[-1] = (out[-1][0], max(out[-1][1], e))
        else:
            out.append((s, e))
    return out


def stream_anti(left: DataFrame, right: DataFrame, delay: str) -> DataFrame:
    """Sequenced anti-semi-join of two streams (k, id, vs, ve); pieces come when they are final."""
    both = left.select(F.col("k").cast("string").alias("k"), F.col("id").cast("long").alias("id"), "vs", "ve", F.lit(1).alias("side"))
    both = both.unionByName(right.select(F.col("k").cast("string").alias("k"), F.col("id").cast("long").alias("id"), "vs", "ve", F.lit(0).alias("side")))
    grouped = both.withWatermark("vs", delay).groupBy("k")
    return grouped.applyInPandasWithState(anti_step, _ROW, "right array<array<long>>, waiting array<array<long>>", "append", GroupStateTimeout.EventTimeTimeout)


def run_available(df: DataFrame, mode: str = "append") -> DataFrame:
    """Process all that is there into a Parquet table in the shared folder and read it.

    The state goes when the run has ended; the table is the caller's.
    """
    spark = df.sparkSession
    top = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    if mode == "append":
        q = df.writeStream.outputMode(mode).option("checkpointLocation", f"{top}/state").trigger(availableNow=True).format("parquet").start(f"{top}/rows")
    else:
        def put(batch: DataFrame, n: int) -> None:
            batch.write.mode("overwrite").parquet(f"{top}/rows")

        q = df.writeStream.outputMode(mode).option("checkpointLocation", f"{top}/state").trigger(availableNow=True).foreachBatch(put).start()
    q.awaitTermination()
    removed(spark, f"{top}/state")
    return spark.read.schema(df.schema).parquet(f"{top}/rows")
