"""Exact top-k by inner product over a vector-approximation file.

The file is a written table of pages.  A page holds the ids of some thousand vectors and one byte for each of
their components: the number of the cell that the component falls into, between the page's least and largest
values.  Cells bound the score of a query with every vector of a page from both sides.  Queries meet pages in
blocks of bounded size on both sides, and the search reads

1. the cells, for the k best lower bounds of each query over all pages: the k-th is a floor under its k-th score;
2. the cells again, for the vectors whose upper bound reaches that floor: the query's candidates;
3. the exact vectors of candidates alone, in the order of their upper bounds and in growing portions, until a
   query's k-th exact score beats the bounds of all candidates that are left.

Vectors that are null, or hold a null or non-finite component, take no part, nor do rows of a null id.
A query sees vectors of its own length only.  Exact repeats of a row count once; a row never meets a
row of its own id.  Ties go to the smaller id.  Rows are ranked by whole scores; those beyond 64 bits are shown
at the ends of the range.  An empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import Scratch, bound_batches

SCALE = 1024
K = 10
CELLS = 256
#: Vectors of a page, queries of a block, and exact vectors read for a query at first (times four each time after).
STRIP = 4096
BLOCK = 512
READ = 32
QUERY_EVERY = 100
#: Queries that may be broadcast to the pages (8 bytes a component each); more are joined by shuffle.
BROADCAST_QUERIES = 4096


def whole_components(vector: Column, scale: int = SCALE) -> Column:
    """floor(scale * x) of each component as a long; null unless all components are finite."""
    fine = F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x.cast("double")) < float("inf")))
    return F.when(fine, F.transform(vector, lambda x: F.floor(F.lit(float(scale)) * x.cast("double"))))


def _flat(column) -> np.ndarray:
    """Lists of equal length as rows of a matrix."""
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    n = len(column)
    return column.flatten().to_numpy(zero_copy_only=False).astype(np.int64).reshape(n, -1)


class Page:
    """Cells of equal width per component over some vectors; ``exact`` says that doubles cannot hold their bounds."""

    def __init__(self, cells: np.ndarray, low: np.ndarray, width: np.ndarray, exact: bool):
        self.cells, self.low, self.width, self.exact = cells, low, width, exact

    @classmethod
    def of(cls, vectors: np.ndarray, cells: int = CELLS) -> Page:
        n, dim = vectors.shape
        low = vectors.min(0) if dim else np.zeros(0, np.int64)
        high = vectors.max(0) if dim else np.zeros(0, np.int64)
        exact = any(abs(int(x)) >= 2**50 for x in (*low.tolist(), *high.tolist()))
        if exact:
            return cls(np.zeros((n, dim), np.uint8), np.zeros(dim, np.int64), np.ones(dim, np.int64), True)
        width = np.maximum(1, -(-(high - low + 1) // cells))
        return cls(((vectors - low) // width).astype(np.uint8), low, width, False)

    def bounds(self, queries: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Lower and upper bounds of the scores of all queries (rows) with all vectors (columns); infinite where unsure."""
        n, m, dim = len(queries), len(self.cells), queries.shape[1]
        lower, upper = np.full((n, m), -np.inf), np.full((n, m), np.inf)
        reach = np.abs(queries.astype(np.float64)).max(1, initial=0)
        top = float(np.abs(self.low).max(initial=0)) + float(self.width.max(initial=0)) * CELLS
        sure = np.flatnonzero(4.0 * max(dim, 1) * reach * top < 2.0**52) if not self.exact else np.zeros(0, np.int64)
        if len(sure):
            q = queries[sure].astype(np.float64)
            corner = (q * self.width) @ self.cells.T.astype(np.float64) + (q @ self.low.astype(np.float64))[:, None]
            slack = q * (self.width - 1)
            lower[sure] = corner + np.minimum(slack, 0).sum(1)[:, None]
            upper[sure] = corner + np.maximum(slack, 0).sum(1)[:, None]
        return lower, upper


_PAGE = "dim int, page long, ids binary, marks binary, cells binary, low binary, width binary, exact boolean"


def write_pages(rows: DataFrame, n: int, scratch: Scratch) -> DataFrame:
    """The approximation file of ``dim, id, mark, v``: one row per page."""

    def build(t: pa.Table) -> pa.Table:
        p = Page.of(_flat(t.column("v")))
        raw = lambda x, kind: [np.ascontiguousarray(x, kind).tobytes()]
        return pa.table({
            "dim": t.column("dim").slice(0, 1),
            "page": t.column("page").slice(0, 1),
            "ids": raw(t.column("id").to_numpy(), np.int64),
            "marks": raw(t.column("mark").to_numpy(), np.int64),
            "cells": raw(p.cells, np.uint8),
            "low": raw(p.low, np.int64),
            "width": raw(p.width, np.int64),
            "exact": [p.exact],
        })

    dealt = rows.select("dim", "id", "mark", "v", F.pmod(F.xxhash64("id", "mark"), F.lit(max(1, -(-n // STRIP)))).alias("page"))
    return scratch.write(dealt.groupBy("dim", "page").applyInArrow(build, _PAGE))


def _met(pages: DataFrame, blocks: DataFrame, n_blocks: int, few: bool, work, schema: str) -> DataFrame:
    """``work(page, its ids and marks, query ids, query marks, queries, floors)`` over every page and every block of queries of its length."""
    dealt = pages.withColumn("block", F.explode(F.sequence(F.lit(0), F.lit(n_blocks - 1))))
    both = dealt.join(F.broadcast(blocks) if few else blocks, ["dim", "block"])
    cols = ["dim", "ids", "marks", "cells", "low", "width", "exact", "qids", "qmarks", "qv", "floors"]
    names = [x.split()[0] for x in schema.split(", ")]

    def run(batches):
        for batch in batches:
            for r in batch.to_pylist():
                of = lambda c, kind: np.frombuffer(r[c], kind) if r[c] else np.zeros(0, kind)  # noqa: E731, B023
                ids, dim = of("ids", np.int64), r["dim"]
                page = Page(of("cells", np.uint8).reshape(len(ids), dim), of("low", np.int64), of("width", np.int64), r["exact"])
                qids = of("qids", np.int64)
                out = work(page, ids, of("marks", np.int64), qids, of("qmarks", np.int64), of("qv", np.int64).reshape(len(qids), dim), of("floors", np.float64))
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in out], names=names)

    return both.select(*cols).mapInArrow(run, schema)


def _best_lower(k: int):
    """The k best lower bounds of each query within a page."""

    def work(page, ids, marks, qids, qmarks, q, floors):
        lower, _ = page.bounds(q)
        lower[qids[:, None] == ids[None, :]] = -np.inf
        best = min(k, len(ids))
        top = np.partition(lower, len(ids) - best, axis=1)[:, len(ids) - best :]
        return np.repeat(qids, best), np.repeat(qmarks, best), np.full(len(qids) * best, q.shape[1], np.int32), top.ravel()

    return work


def _reaching(page, ids, marks, qids, qmarks, q, floors):
    """The vectors of a page whose upper bound reaches a query's floor."""
    _, upper = page.bounds(q)
    at = (upper >= floors[:, None]) & (qids[:, None] != ids[None, :])
    i, j = np.nonzero(at)
    return qids[i], qmarks[i], np.full(len(i), q.shape[1], np.int32), ids[j], marks[j], upper[i, j]


def _blocks(queries: DataFrame, n_blocks: int, floors: DataFrame | None, scratch: Scratch) -> DataFrame:
    """Queries as one row per block and length, with the floors known so far."""
    if floors is None:
        q = queries.withColumn("floor", F.lit(float("-inf")))
    else:
        q = queries.join(floors, ["id", "mark", "dim"], "left").withColumn("floor", F.coalesce("floor", F.lit(float("-inf"))))
    q = q.withColumn("block", F.pmod(F.xxhash64("id", "mark"), F.lit(n_blocks)).cast("int"))

    def pack(t: pa.Table) -> pa.Table:
        raw = lambda x, kind: [np.ascontiguousarray(x, kind).tobytes()]
        return pa.table({
            "dim": t.column("dim").slice(0, 1),
            "block": t.column("block").slice(0, 1),
            "qids": raw(t.column("id").to_numpy(), np.int64),
            "qmarks": raw(t.column("mark").to_numpy(), np.int64),
            "qv": raw(_flat(t.column("v")), np.int64),
            "floors": raw(t.column("floor").to_numpy(), np.float64),
        })

    return scratch.write(q.groupBy("dim", "block").applyInArrow(pack, "dim int, block int, qids binary, qmarks binary, qv binary, floors binary"))


_SCORED = "qid long, qmark long, dim int, id long, hi long, mid long, lo long, score long, near double"


def _scored(pairs: DataFrame) -> DataFrame:
    """Exact scores of ``qid, qmark, dim, id, q, v``: in three parts that sort like the whole, cut to 64 bits, and as a double."""

    def work(batches):
        for batch in batches:
            keep = [batch.column(i) for i in range(4)]
            parts: list[list] = [[], [], [], [], []]
            for a, b in zip(batch.column(4), batch.column(5), strict=True):
                a, b = (x.values.to_numpy(zero_copy_only=False) for x in (a, b))
                small = not len(a) or float(np.abs(a.astype(np.float64)).max()) * float(np.abs(b.astype(np.float64)).max()) * len(a) < 2.0**62
                s = int(a @ b) if small else sum(int(x) * int(y) for x, y in zip(a.tolist(), b.tolist(), strict=True))
                some = (s >> 120, (s >> 60) & (2**60 - 1), s & (2**60 - 1), max(-(2**63), min(2**63 - 1, s)), float(s))
                for part, x in zip(parts, some, strict=True):
                    part.append(x)
            kinds = [pa.int64()] * 4 + [pa.float64()]
            yield pa.RecordBatch.from_arrays([*keep, *map(pa.array, parts, kinds)], names=[x.split()[0] for x in _SCORED.split(", ")])

    return pairs.select("qid", "qmark", "dim", "id", "q", "v").mapInArrow(work, _SCORED)


#: Parts of a score, which are ordered as they stand.
_ORDER = ("hi", "mid", "lo")


def search(vectors: DataFrame, is_query: Column, k: int = K, vec_id: str = "vec_id", vector: str = "embedding", scale: int = SCALE) -> DataFrame:
    """``query_id, rank, vec_id, score``: the k best rows for every row that ``is_query`` names."""
    bound_batches(vectors.sparkSession)
    scratch = Scratch(vectors.sparkSession)
    rows = vectors.select(F.col(f"`{vec_id}`").cast("long").alias("id"), whole_components(F.col(f"`{vector}`"), scale).alias("v"), is_query.alias("asks"))
    rows = rows.where(F.col("id").isNotNull() & F.col("v").isNotNull()).select("id", F.xxhash64("v").alias("mark"), F.size("v").alias("dim"), "v", "asks")
    once = ["id", "mark", "dim"]
    n, asked = rows.agg(F.count(F.lit(1)), F.count_if("asks")).first()
    queries = scratch.write(rows.where("asks").select(*once, "v").dropDuplicates(once))
    n_blocks, few = max(1, -(-asked // BLOCK)), asked <= BROADCAST_QUERIES
    pages = write_pages(rows.dropDuplicates(once), n, scratch)

    first = _blocks(queries, n_blocks, None, scratch)
    lower = _met(pages, first, n_blocks, few, _best_lower(k), "qid long, qmark long, dim int, low double")
    by_low = Window.partitionBy("qid", "qmark", "dim").orderBy(F.col("low").desc())
    floors = lower.withColumn("r", F.row_number().over(by_low)).where(F.col("r") <= k).groupBy("qid", "qmark", "dim")
    floors = scratch.write(floors.agg(F.when(F.count(F.lit(1)) == k, F.min("low")).alias("floor")).select(F.col("qid").alias("id"), F.col("qmark").alias("mark"), "dim", "floor"))
    second = _blocks(queries, n_blocks, floors, scratch)
    near = _met(pages, second, n_blocks, few, _reaching, "qid long, qmark long, dim int, id long, mark long, up double")
    by_up = Window.partitionBy("qid", "qmark", "dim").orderBy(F.col("up").desc(), "id", "mark")
    near = scratch.write(near.withColumn("place", F.row_number().over(by_up)))
    scratch.drop(pages, first, second, floors)

    asks = queries.select(F.col("id").alias("qid"), F.col("mark").alias("qmark"), "dim", F.col("v").alias("q"))
    best = Window.partitionBy("qid", "qmark", "dim").orderBy(*[F.col(c).desc() for c in _ORDER], "id")
    left, found, read = near, None, READ
    while True:  # a portion in order of the bounds, for the queries that are not certain yet
        portion = left.where(F.col("place") <= read)
        fetched = rows.select(*once, "v").join(portion, once).dropDuplicates(["qid", "qmark", *once])
        scored = _scored(fetched.join(asks, ["qid", "qmark", "dim"]))
        scored = scored if found is None else scored.unionByName(found)
        now = scratch.write(scored.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).drop("rank"))
        kth = now.withColumn("rank", F.row_number().over(best)).where(F.col("rank") == k)
        kth = kth.select("qid", "qmark", "dim", F.col("near").alias("kth"))
        after = left.where(F.col("place") > read)
        # a bound that an exact score beats by more than rounding cannot be reached
        sure = F.col("kth").isNotNull() & (F.col("up") < F.col("kth") - F.abs("kth") * F.lit(1e-12))
        ahead = scratch.write(after.join(kth, ["qid", "qmark", "dim"], "left").where(~sure).select(*near.columns))
        scratch.drop(*[t for t in (found, None if left is near else left) if t is not None])
        found, left, read = now, ahead, read * 4
        if ahead.isEmpty():
            break
    scratch.drop(near, queries)
    ranked = found.withColumn("rank", F.row_number().over(best))
    return ranked.select(F.col("qid").alias("query_id"), "rank", F.col("id").alias("vec_id"), "score")


ORACLE_SQL = f"""
WITH r AS (
  SELECT DISTINCT vec_id, list_transform(embedding, lambda x: CAST(floor({SCALE}.0::DOUBLE * CAST(x AS DOUBLE)) AS BIGINT)) AS v FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (
  SELECT q.vec_id AS query_id, c.vec_id, CAST(list_sum(list_transform(range(1, len(q.v) + 1), lambda i: q.v[i] * c.v[i])) AS BIGINT) AS score
  FROM r q JOIN r c ON q.vec_id % {QUERY_EVERY} = 0 AND q.vec_id <> c.vec_id AND len(q.v) = len(c.v))
SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, score FROM (
  SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s) WHERE rank <= {K}
"""
