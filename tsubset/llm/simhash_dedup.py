"""SimHash near-dedup with multi-index hashing.

A fingerprint is cut into segments, and a table keyed by (segment number, segment value) holds every
fingerprint once per segment.  Two fingerprints within the asked distance r are, in at least one of m
segments, within r / m bits (pigeonhole; of r = m * q + a, q bits in the first a + 1 segments or q - 1 in
another), so for each segment the Hamming ball of that radius is enumerated, its values' entries are fetched,
and the complete distance of every match is verified.

A segment value that very many fingerprints share is no hot entry: it is split by chunks of the other bits,
r + 1 of them, one of which two linked fingerprints have in common.  Exact copies collapse to one fingerprint
before anything is enumerated.

A null text counts as empty; texts without words have fingerprint 0 and link like any other; repeated
rows are rows of their own; a null ``doc_id`` never names a component unless nothing else can; an empty
table gives no rows.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import bound_batches, checkpointed
from .graph import components

WORDS = 3
SEED = 42
DISTANCE = 2
SEGMENTS = 2
#: Entries of a segment value beyond which it is split by the other bits.
HOT = 1024
CHUNK = 1 << 16
#: Drop lists of up to this many ids (8 bytes each) are broadcast; larger ones are joined by shuffle.
BROADCAST_IDS = 500_000

_BITS = ((np.arange(256)[:, None] >> np.arange(8)) & 1).astype(np.int64)


def fingerprint(data: bytes, width: int = WORDS) -> int:
    """Unsigned 64-bit SimHash of UTF-8 ``data``: a bit is set where more than half the shingles' hashes set it."""
    import xxhash

    words = data.lower().split()  # on bytes: A-Z only, and the six ASCII white-space characters
    if not words:
        return 0
    digest, joined = xxhash.xxh64_intdigest, b" ".join(words)
    if len(words) <= width:
        return digest(joined, SEED)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])
    n, ones = len(words) - width + 1, np.zeros(64, np.int64)
    for at in range(0, n, CHUNK):
        to = min(n, at + CHUNK)
        h = [digest(joined[a:b], SEED) for a, b in zip(starts[at:to].tolist(), ends[at + width - 1 : to + width - 1].tolist(), strict=True)]
        octets = np.array(h, np.uint64).astype("<u8").view(np.uint8).reshape(-1, 8)
        for k in range(8):
            ones[8 * k : 8 * k + 8] += np.bincount(octets[:, k], minlength=256) @ _BITS
    return sum(1 << k for k in range(64) if 2 * int(ones[k]) > n)


def fingerprints(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", words: int = WORDS) -> DataFrame:
    """``doc_id, th, fp`` of every row; ``fp`` holds the 64 bits as a signed long, ``th`` is a hash of the text."""
    bound_batches(docs.sparkSession)
    rows = docs.select(F.col(f"`{doc_id}`").cast("long").alias("doc_id"), text_hash(text).alias("th"), F.col(f"`{text}`").cast("string").alias("text"))

    def work(batches):
        for batch in batches:
            fps = [fingerprint(t.encode(), words) if t else 0 for t in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(np.array(fps, np.uint64).view(np.int64))], names=["doc_id", "th", "fp"])

    return rows.mapInArrow(work, "doc_id long, th long, fp long")


def _signed(mask: int) -> int:
    return mask - (1 << 64) if mask >> 63 else mask


def _bits(fp: Column, lo: int, hi: int) -> Column:
    """Bits lo to hi - 1 as a number."""
    return F.shiftrightunsigned(fp, lo).bitwiseAND(F.lit(_signed((1 << (hi - lo)) - 1)))


def ball(width: int, radius: int) -> list[int]:
    """All numbers of ``width`` bits with ``radius`` ones at most."""
    return [sum(1 << k for k in at) for r in range(radius + 1) for at in combinations(range(width), r)]


def _cuts(bits: int, parts: int) -> list[tuple[int, int]]:
    ends = [bits * i // parts for i in range(parts + 1)]
    return list(zip(ends[:-1], ends[1:], strict=True))


def _others(fp: Column, lo: int, hi: int) -> Column:
    """The fingerprint without its bits lo to hi - 1, closed up."""
    low = fp.bitwiseAND(F.lit(_signed((1 << lo) - 1)))
    return low if hi == 64 else low.bitwiseOR(F.shiftleft(F.shiftrightunsigned(fp, hi), lo))


def links(distinct: DataFrame, distance: int = DISTANCE, segments: int = SEGMENTS, fp: str = "fp", hot: int | None = None) -> DataFrame:
    """``a, b``: all pairs of distinct fingerprints that differ in ``distance`` bits or fewer; a pair may come more than once."""
    most, extra = divmod(distance, segments)
    cuts = _cuts(64, segments)
    radius = [most if i <= extra else most - 1 for i in range(segments)]
    used = [i for i in range(segments) if radius[i] >= 0]
    f = F.col(fp)
    entry = [F.struct(F.lit(i).alias("s"), _bits(f, *cuts[i]).alias("v")) for i in used]
    table = distinct.select(f.alias("b"), F.inline(F.array(*entry)))

    def around(i: int) -> Column:
        masks = F.array(*[F.lit(_signed(m)).cast("long") for m in ball(cuts[i][1] - cuts[i][0], radius[i])])
        return F.transform(masks, lambda m: F.struct(F.lit(i).alias("ps"), _bits(f, *cuts[i]).bitwiseXOR(m).alias("pv")))

    probes = distinct.select(f.alias("a"), F.inline(F.concat(*map(around, used))))
    near = (F.col("a") < F.col("b")) & (F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) <= distance)
    met = (F.col("ps") == F.col("s")) & (F.col("pv") == F.col("v"))
    crowded = checkpointed(table.groupBy(F.col("s").alias("hs"), F.col("v").alias("hv")).count().where(F.col("count") > (HOT if hot is None else hot)).select("hs", "hv"))
    if crowded.isEmpty():
        return probes.join(table, met & near).select("a", "b")
    in_table, in_probes = (F.col("s") == F.col("hs")) & (F.col("v") == F.col("hv")), (F.col("ps") == F.col("hs")) & (F.col("pv") == F.col("hv"))
    plain = probes.join(table.join(crowded, in_table, "left_anti"), met & near).select("a", "b")

    def split(df: DataFrame, x: str, seg: str, names: tuple[str, str]) -> DataFrame:
        rest = F.lit(0).cast("long")
        for i in used:
            rest = F.when(F.col(seg) == i, _others(F.col(x), *cuts[i])).otherwise(rest)
        width = max(64 - (cuts[i][1] - cuts[i][0]) for i in used)
        chunks = [F.struct(F.lit(c).alias(names[0]), _bits(F.col("__rest"), lo, hi).alias(names[1])) for c, (lo, hi) in enumerate(_cuts(width, distance + 1))]
        return df.withColumn("__rest", rest).select(*df.columns, F.inline(F.array(*chunks)))

    t = split(table.join(crowded, in_table, "left_semi"), "b", "s", ("c", "cv"))
    q = split(probes.join(crowded, in_probes, "left_semi"), "a", "ps", ("pc", "pcv"))
    inside = q.join(t, met & (F.col("pc") == F.col("c")) & (F.col("pcv") == F.col("cv")) & near).select("a", "b")
    return plain.unionAll(inside)


def _members(docs: DataFrame, doc_id: str, text: str, words: int, distance: int, segments: int) -> DataFrame:
    """``doc_id, th, fp, root, component_id`` of every row; ``th`` is a hash of its text."""
    fps = checkpointed(fingerprints(docs, doc_id, text, words))
    groups = checkpointed(fps.groupBy("fp").agg(F.min("doc_id").alias("least")))
    stars = checkpointed(components(links(groups, distance, segments)))
    # fingerprints that have a link: the smallest id over the whole component
    member = groups.join(stars, groups["fp"] == stars["node"], "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    member = checkpointed(member)
    lowest = checkpointed(member.groupBy("root").agg(F.min("least").alias("component_id")))
    named = checkpointed(member.join(lowest, "root").select(F.col("fp").alias("k"), "root", "component_id"))
    return fps.join(named, F.col("fp") == F.col("k")).drop("k")


def near_duplicates(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", words: int = WORDS, distance: int = DISTANCE, segments: int = SEGMENTS) -> DataFrame:
    """``doc_id, fingerprint, component_id`` of every row of ``docs``."""
    rows = _members(docs, doc_id, text, words, distance, segments)
    return rows.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def deduplicate(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", words: int = WORDS, distance: int = DISTANCE, segments: int = SEGMENTS) -> DataFrame:
    """``docs`` with one document of each component: the one of the smallest id."""
    return keep_least(docs, _members(docs, doc_id, text, words, distance, segments).select("doc_id", "th", "root"), doc_id, text)


def text_hash(text: str) -> Column:
    """Tells the texts of one id apart."""
    return F.xxhash64(F.col(f"`{text}`").cast("string"))


def keep_least(docs: DataFrame, groups: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """``docs`` with one row of each of ``groups`` (``doc_id, th, root`` of every row): the one of the smallest id.

    Rows are told apart by id and text, so an id may stand for several documents.  Rows of a null id stay;
    rows that agree in id and text become one row.
    """
    found = checkpointed(groups.where("doc_id IS NOT NULL").groupBy("root", "doc_id", "th").agg(F.count(F.lit(1)).alias("n")))
    least = found.groupBy("root").agg(F.min(F.struct("doc_id", "th")).alias("m"))
    marked = checkpointed(found.join(least, "root").select("doc_id", "th", (F.struct("doc_id", "th") == F.col("m")).alias("stays"), "n"))
    drop = checkpointed(marked.where("NOT stays").select(F.col("doc_id").cast("long").alias("__d"), F.col("th").alias("__h")))
    here = (F.col(f"`{doc_id}`").cast("long") == F.col("__d")) & (text_hash(text) == F.col("__h"))
    kept = docs.join(F.broadcast(drop) if drop.count() <= BROADCAST_IDS else drop, here, "left_anti")
    many = checkpointed(marked.where("stays AND n > 1").select(F.col("doc_id").cast("long").alias("__d"), F.col("th").alias("__h")))
    if not many.isEmpty():
        side = F.broadcast(many) if many.count() <= BROADCAST_IDS else many
        kept = kept.join(side, here, "left_anti").unionByName(kept.join(side, here, "left_semi").dropDuplicates([doc_id, text]))
    return kept
