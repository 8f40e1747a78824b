"""Sharding by a k-d tree: weighted medians along the widest metadata dimension, down to the target bytes.

Dimensions are source, language and length; each is an order-preserving 31-bit value followed by 31
hash bits of the text, so that a split can fall anywhere inside a frequent value.  The unit of a split
is a group of equal texts: copies stay together unless their bytes exceed ``1 / PIECES`` of a shard,
when they are dealt into pieces.  Splits are found exactly by narrowing histograms: every pass sends
the driver at most ``BUCKETS`` sums for each open node of the tree.

DataFrame functions only.  Law: ``bytes``.  Null and empty texts are equal texts of 0 bytes; null
sources and languages sort as empty strings; a null ``doc_id`` is an id like any other; repeated rows
get a slot each; an empty table gives no rows.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import checkpointed

BUCKETS = 1024
PIECES = 4
ROW_BYTES = 8
DIMS = ("k_source", "k_lang", "k_length")


@dataclass
class Node:
    """A leaf if ``dim`` is unset; otherwise rows of ``key <= at`` go to ``low``."""

    shards: int
    first: int
    dim: str | None = None
    at: int = 0
    low: "Node | None" = None
    high: "Node | None" = None


def _text_keys(text: Column) -> list[Column]:
    t = F.coalesce(text, F.lit(""))
    return [(F.octet_length(t) + ROW_BYTES).cast("long").alias("__size"), F.crc32(t).alias("__crc"), F.xxhash64(t).alias("__h")]


def _prefix(low: str | None, high: str | None) -> int:
    """Bytes that all strings between two share."""
    a, b = (low or "").encode(), (high or "").encode()
    n = 0
    while n < min(len(a), len(b)) and a[n] == b[n]:
        n += 1
    return n


def _string_value(value: Column, skip: int) -> Column:
    """The 31 leading bits after ``skip`` shared bytes, in the order of the strings."""
    digits = F.rpad(F.substring(F.hex(F.encode(F.coalesce(value, F.lit("")), "UTF-8")), 2 * skip + 1, 8), 8, "0")
    return F.shiftright(F.conv(digits, 16, 10).cast("long"), 1)


def _piece(big: dict[int, int], doc: Column) -> Column:
    """Which piece of its group a row belongs to; groups that are not split have piece 0."""
    if not big:
        return F.lit(0).cast("long")
    n = F.create_map(*[F.lit(x) for kv in big.items() for x in kv])[F.col("__h")]
    return F.coalesce(F.pmod(F.xxhash64(doc, F.lit(7)), n), F.lit(0)).cast("long")


def _units(rows: DataFrame, shards: int) -> tuple[DataFrame, dict[int, int]]:
    """One row per group of equal texts, or per piece of a large one, with its bytes and keys."""
    groups = checkpointed(
        rows.groupBy("__h", "__crc", "__size").agg(F.sum("__size").alias("bytes"), F.min("__source").alias("s"), F.min("__lang").alias("l"))
    )
    ends = groups.agg(F.sum("bytes"), F.min("s"), F.max("s"), F.min("l"), F.max("l")).first()
    most = max(1, (ends[0] or 0) // (shards * PIECES))
    # each holds more than 1 / (shards * PIECES) of all bytes, so there are fewer than shards * PIECES
    large = groups.where((F.col("bytes") > most) & (F.col("bytes") > F.col("__size"))).select("__h", "bytes").collect()
    big = {r[0]: -(-r[1] // most) for r in large}
    small = groups.where(~F.col("__h").isin(list(big))) if big else groups
    units = small.withColumn("piece", F.lit(0).cast("long"))
    if big:
        dealt = rows.where(F.col("__h").isin(list(big))).withColumn("piece", _piece(big, F.col("__doc")))
        dealt = dealt.groupBy("__h", "__crc", "__size", "piece").agg(F.sum("__size").alias("bytes"))
        units = units.unionByName(dealt.join(F.broadcast(groups.where(F.col("__h").isin(list(big))).drop("bytes")), ["__h", "__crc", "__size"]))
    tie = F.shiftrightunsigned(F.xxhash64("__h", "__crc", "__size", "piece"), 33)
    at = lambda v: F.shiftleft(v.cast("long"), 31) + tie
    units = units.select(
        "__h",
        "__crc",
        "__size",
        "piece",
        "bytes",
        at(_string_value(F.col("s"), _prefix(ends[1], ends[2]))).alias("k_source"),
        at(_string_value(F.col("l"), _prefix(ends[3], ends[4]))).alias("k_lang"),
        at(F.least(F.col("__size"), F.lit(2**31 - 1))).alias("k_length"),
    )
    return checkpointed(units), big


def _leaf(node: Node, of: dict[int, int]) -> Column:
    """The number, by ``of``, of the open node that a unit falls into."""
    if node.dim is None:
        return F.lit(of.get(id(node), -1))
    return F.when(F.col(node.dim) <= F.lit(node.at), _leaf(node.low, of)).otherwise(_leaf(node.high, of))


def _choose(stats, widest: dict[str, int]) -> str:
    """The dimension of the largest spread of values against the spread over all units."""
    return max(DIMS, key=lambda d: ((stats[f"hi_{d}"] >> 31) - (stats[f"lo_{d}"] >> 31)) / max(1, widest[d]))


def grow_tree(units: DataFrame, shards: int) -> Node:
    """Split level by level; the driver sees sums of at most ``BUCKETS`` buckets per open node and pass."""
    root = Node(shards, 0)
    level, widest = [root], None
    while level:
        of = {id(n): i for i, n in enumerate(level)}
        at_node = units.withColumn("node", _leaf(root, of)).where(F.col("node") >= 0)
        ends = [f(d).alias(f"{name}_{d}") for d in DIMS for name, f in (("lo", F.min), ("hi", F.max))]
        found = {r["node"]: r for r in at_node.groupBy("node").agg(F.sum("bytes").alias("bytes"), *ends).collect()}
        if widest is None:
            widest = {d: (found[0][f"hi_{d}"] >> 31) - (found[0][f"lo_{d}"] >> 31) for d in DIMS} if found else {}
        open_ = {}
        for i, node in enumerate(level):
            node.low, node.high = Node(node.shards // 2, node.first), Node(node.shards - node.shards // 2, node.first + node.shards // 2)
            if i not in found:  # no unit comes here
                node.dim, node.at = DIMS[0], -1
                continue
            node_dim = _choose(found[i], widest)
            open_[i] = [node_dim, found[i][f"lo_{node_dim}"], found[i][f"hi_{node_dim}"], 0, found[i]["bytes"] * node.low.shards / node.shards]
        while open_:
            bucket = F.lit(None).cast("long")
            for i, (dim, lo, hi, _, _) in open_.items():
                inside = (F.col("node") == i) & F.col(dim).between(lo, hi)
                bucket = F.when(inside, F.expr(f"({dim} - {lo}) div {(hi - lo) // BUCKETS + 1}")).otherwise(bucket)
            key = F.lit(None).cast("long")
            for i, (dim, *_) in open_.items():
                key = F.when(F.col("node") == i, F.col(dim)).otherwise(key)
            sums = at_node.withColumn("bucket", bucket).where(F.col("bucket").isNotNull()).withColumn("key", key)
            sums = sums.groupBy("node", "bucket").agg(F.sum("bytes").alias("bytes"), F.min("key").alias("lo"), F.max("key").alias("hi")).collect()
            for i in list(open_):
                dim, _, _, below, goal = open_[i]
                for r in sorted((r for r in sums if r["node"] == i), key=lambda r: r["bucket"]):
                    if below + r["bytes"] >= goal:
                        break
                    below += r["bytes"]
                if r["lo"] == r["hi"]:  # one key: cut on its nearer side
                    level[i].dim = dim
                    level[i].at = r["hi"] if abs(below + r["bytes"] - goal) <= abs(goal - below) else r["lo"] - 1
                    del open_[i]
                else:
                    open_[i] = [dim, r["lo"], r["hi"], below, goal]
        level = [child for node in level for child in (node.low, node.high) if child.shards > 1]
    return root


def _shard(node: Node) -> Column:
    if node.dim is None:
        return F.lit(node.first)
    return F.when(F.col(node.dim) <= F.lit(node.at), _shard(node.low)).otherwise(_shard(node.high))


def _placed(docs: DataFrame, shards: int, doc_id: str, text: str, source: str, lang: str) -> tuple[DataFrame, DataFrame, dict[int, int]]:
    """Rows without their texts, the shard of every unit, and the pieces of large groups."""
    marks = [F.col(f"`{doc_id}`").alias("__doc"), F.col(f"`{source}`").cast("string").alias("__source"), F.col(f"`{lang}`").cast("string").alias("__lang")]
    rows = checkpointed(docs.select(*marks, *_text_keys(F.col(f"`{text}`"))))
    units, big = _units(rows, shards)
    return rows, units.select("__h", "__crc", "__size", "piece", _shard(grow_tree(units, shards)).cast("int").alias("__shard")), big


def assign(docs: DataFrame, shards: int = 24, doc_id: str = "doc_id", text: str = "text", source: str = "source", lang: str = "lang") -> DataFrame:
    """``docs`` itself, whole, plus ``shard``; a column of that name is replaced."""
    _, placed, big = _placed(docs, shards, doc_id, text, source, lang)
    cols = [F.col(f"`{c}`") for c in docs.columns if c != "shard"]
    keyed = docs.select(*cols, *_text_keys(F.col(f"`{text}`"))).withColumn("piece", _piece(big, F.col(f"`{doc_id}`")))
    return keyed.join(placed, ["__h", "__crc", "__size", "piece"]).select(*cols, F.col("__shard").alias("shard"))


def with_slots(placed: DataFrame) -> DataFrame:
    """Add ``__slot``: gapless positions within each shard, counted by where rows lie after a checkpoint."""
    fixed = checkpointed(placed)
    fixed = fixed.withColumn("__part", F.spark_partition_id()).withColumn("__pos", F.monotonically_increasing_id())
    counts = fixed.groupBy("__shard", "__part").agg(F.count(F.lit(1)).alias("n"))
    earlier = Window.partitionBy("__shard").orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select("__shard", "__part", F.coalesce(F.sum("n").over(earlier), F.lit(0)).alias("offset"))
    here = Window.partitionBy("__shard", "__part").orderBy("__pos")
    numbered = fixed.withColumn("rn", F.row_number().over(here))
    return numbered.join(offsets, ["__shard", "__part"]).withColumn("__slot", F.col("offset") + F.col("rn") - 1)


def shard(docs: DataFrame, shards: int = 24) -> DataFrame:
    """``doc_id, size, text_crc32, law, shard, slot, grown_shard`` of every row of ``docs``."""
    rows, placed, big = _placed(docs, shards, "doc_id", "text", "source", "lang")
    keyed = rows.withColumn("piece", _piece(big, F.col("__doc"))).join(placed, ["__h", "__crc", "__size", "piece"])
    out = with_slots(keyed.select("__doc", "__size", "__crc", "__shard"))
    return out.select(
        F.col("__doc").alias("doc_id"),
        F.col("__size").alias("size"),
        F.col("__crc").cast("long").alias("text_crc32"),
        F.lit("bytes").alias("law"),
        F.col("__shard").alias("shard"),
        F.col("__slot").cast("long").alias("slot"),
        F.lit(None).cast("int").alias("grown_shard"),
    )
