"""Connected components: on the driver up to a bound, beyond it by alternating stars in tables of the shared folder."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch

#: Edges (16 bytes each) up to which components are found on the driver: every round costs a dozen jobs.
LOCAL_EDGES = 250_000


def _joined(edges: list[tuple[int, int]]) -> dict[int, int]:
    """Every node's smallest one of its component."""
    up: dict[int, int] = {}

    def top(x: int) -> int:
        root = x
        while up.setdefault(root, root) != root:
            root = up[root]
        while up[x] != root:
            up[x], x = root, up[x]
        return root

    for a, b in edges:
        a, b = top(a), top(b)
        up[max(a, b)] = min(a, b)
    return {x: top(x) for x in up}


def components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """``node, root`` of every node that an edge touches and that is not its component's smallest.

    A round turns every node's larger neighbours, then its smaller ones, towards the smallest it knows;
    rounds end when the edges stay as they are, which takes about log(longest path) of them.  Both
    sides of each join come straight from an exchange, so that a hub's edges can be split by AQE.
    """
    spark = edges.sparkSession
    scratch = Scratch(spark)
    now, before = scratch.write(edges.select(F.greatest(a, b).alias("a"), F.least(a, b).alias("b")).where("a <> b").distinct()), None
    if now.count() <= LOCAL_EDGES:
        rows = now.toArrow()
        found = sorted((x, r) for x, r in _joined(list(zip(*(c.to_pylist() for c in rows.columns), strict=True))).items() if x != r)
        scratch.drop(now)
        kind = rows.schema.field(0).type
        return spark.createDataFrame(pa.table({"node": pa.array([x for x, _ in found], kind), "root": pa.array([r for _, r in found], kind)}))
    while True:
        mark = now.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if tuple(mark) == before or mark[0] == 0:
            return now.select(F.col("a").alias("node"), F.col("b").alias("root"))
        before = tuple(mark)
        both = now.select(F.col("a").alias("u"), F.col("b").alias("v")).unionAll(now.select(F.col("b").alias("u"), F.col("a").alias("v")))
        least = scratch.write(both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m")))
        large = scratch.write(both.where("v > u").join(least, "u").select(F.col("v").alias("a"), F.col("m").alias("b")).distinct())
        lowest = scratch.write(large.groupBy("a").agg(F.min("b").alias("m")))
        turned = large.join(lowest, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
        after = scratch.write(turned.unionAll(lowest.select("a", F.col("m").alias("b"))).distinct())
        scratch.drop(now, least, large, lowest)
        scratch.free()
        now = after
