"""Token counts: an exact histogram of encoded lengths whose suffix sums answer every context limit.

Documents are encoded whole and only their lengths leave the task, so what is shuffled is one row per
distinct length and task.  Suffix sums are built in two levels (within blocks of lengths, then over
blocks), so no task ever holds the whole histogram.
"""

from __future__ import annotations

import base64

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import bound_batches, checkpointed

VOCABULARY = "/opt/tokenizers/byte_bpe_50k.tiktoken"

#: Fixed value: the split pattern that belongs to the byte-level rank files.
SPLIT_PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""

BLOCK = 512

_encoders: dict = {}


def _encoder(raw: bytes):
    """One encoder per Python worker and vocabulary."""
    key = hash(raw)
    if key not in _encoders:
        import tiktoken

        ranks = {base64.b64decode(a): int(b) for a, b in (line.split() for line in raw.splitlines() if line.strip())}
        _encoders[key] = tiktoken.Encoding("lengths", pat_str=SPLIT_PATTERN, mergeable_ranks=ranks, special_tokens={})
    return _encoders[key]


def encoded_lengths(docs: DataFrame, vocabulary: str = VOCABULARY, text: str = "text", out: str = "n_tokens") -> DataFrame:
    """``docs`` without its text, plus the number of tokens of the whole text.

    Null and empty texts have 0 tokens.  Strings that look like special tokens are ordinary text.
    A column of ``docs`` that is called like ``out`` is replaced.
    """
    spark = docs.sparkSession
    bound_batches(spark)
    with open(vocabulary, "rb") as f:
        raw = spark.sparkContext.broadcast(f.read())  # a rank file: 50,000 short lines
    keep = [c for c in docs.columns if c not in (text, out)]
    source = docs.select(*[F.col(f"`{c}`") for c in keep], F.col(f"`{text}`").cast("string").alias(text))
    schema = source.select(*[F.col(f"`{c}`") for c in keep], F.lit(0).cast("long").alias(out)).schema

    def lengths(batches):
        encode = _encoder(raw.value).encode_ordinary
        for batch in batches:
            n = [len(encode(t)) if t else 0 for t in batch.column(batch.num_columns - 1).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(n, pa.int64())], names=[*keep, out])

    return source.mapInArrow(lengths, schema)


def histogram(lengths: DataFrame, length: str = "n_tokens") -> DataFrame:
    """One row per distinct length: ``n_tokens, n_docs``; an empty input gives no rows."""
    return lengths.groupBy(F.col(length).alias("n_tokens")).agg(F.count(F.lit(1)).alias("n_docs"))


def with_suffix_sums(hist: DataFrame, block: int = BLOCK) -> DataFrame:
    """Add to each length what any limit equal to it would need.

    ``docs_ge``/``tokens_ge``: documents and tokens of documents at least this long; ``docs_le`` and
    ``quantile``: documents at most this long and their share; ``truncated_total``: tokens left when
    every document is cut to this length; ``total_tokens``: tokens in all.
    """
    h = hist.withColumn("tokens", F.col("n_tokens") * F.col("n_docs")).withColumn("block", F.floor(F.col("n_tokens") / block))
    blocks = h.groupBy("block").agg(F.sum("n_docs").alias("bd"), F.sum("tokens").alias("bt"))
    # a row per BLOCK lengths: a thousandth of what is already a histogram
    later = Window.orderBy(F.col("block").desc()).rowsBetween(Window.unboundedPreceding, -1)
    whole = Window.orderBy(F.col("block").desc()).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    carry = blocks.select(
        "block",
        F.coalesce(F.sum("bd").over(later), F.lit(0)).alias("cd"),
        F.coalesce(F.sum("bt").over(later), F.lit(0)).alias("ct"),
        F.sum("bd").over(whole).alias("all_docs"),
        F.sum("bt").over(whole).alias("total_tokens"),
    )
    inner = Window.partitionBy("block").orderBy(F.col("n_tokens").desc()).rowsBetween(Window.unboundedPreceding, 0)
    full = h.join(carry, "block").select(
        "n_tokens",
        "n_docs",
        (F.col("cd") + F.sum("n_docs").over(inner)).alias("docs_ge"),
        (F.col("ct") + F.sum("tokens").over(inner)).alias("tokens_ge"),
        "all_docs",
        "total_tokens",
    )
    return full.select(
        "n_tokens",
        "n_docs",
        "docs_ge",
        "tokens_ge",
        (F.col("all_docs") - F.col("docs_ge") + F.col("n_docs")).alias("docs_le"),
        ((F.col("all_docs") - F.col("docs_ge") + F.col("n_docs")) / F.col("all_docs")).alias("quantile"),
        (F.col("total_tokens") - F.col("tokens_ge") + F.col("n_tokens") * F.col("docs_ge")).alias("truncated_total"),
        "total_tokens",
    )


def totals_for_limits(sums: DataFrame, limits: list[int]) -> DataFrame:
    """Per context limit: documents over it, and tokens left after cutting to it.

    A limit needs the first length above it only: what lies above is that row's suffix sums.
    """
    spark = sums.sparkSession
    asked = F.broadcast(spark.createDataFrame([(int(x),) for x in limits], "`limit` long"))
    above = sums.join(asked, F.col("n_tokens") > F.col("limit"))
    per = above.groupBy("limit").agg(F.min(F.struct("n_tokens", "docs_ge", "tokens_ge")).alias("m"))
    total = sums.agg(F.max("total_tokens").alias("total_tokens"))
    return (
        asked.join(per, "limit", "left")
        .join(F.broadcast(total))
        .select(
            "limit",
            F.coalesce("m.docs_ge", F.lit(0)).alias("docs_over"),
            (F.coalesce("total_tokens", F.lit(0)) - F.coalesce("m.tokens_ge", F.lit(0)) + F.col("limit") * F.coalesce("m.docs_ge", F.lit(0))).alias("truncated_total"),
        )
    )


def quantiles(sums: DataFrame, probabilities: list[float]) -> DataFrame:
    """Per probability the smallest length that at least that share of documents does not exceed."""
    asked = F.broadcast(sums.sparkSession.createDataFrame([(float(p),) for p in probabilities], "p double"))
    return sums.join(asked, F.col("quantile") >= F.col("p")).groupBy("p").agg(F.min("n_tokens").alias("n_tokens"))


def token_counts(docs: DataFrame, vocabulary: str = VOCABULARY, text: str = "text") -> DataFrame:
    """Histogram of encoded lengths of ``docs`` with suffix sums; see ``with_suffix_sums``.

    The histogram is written once, so that its two readers do not encode the texts again.
    """
    return with_suffix_sums(checkpointed(histogram(encoded_lengths(docs.select(F.col(f"`{text}`")), vocabulary, text))))
