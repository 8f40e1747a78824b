"""Benchmark decontamination by pigeonhole edit matching.

A test item of m characters may differ from a passage by k = ``rate`` * m edits.  Cut into k + 1 pieces,
at least one piece of it must then stand in the passage as it is.  An Aho-Corasick automaton finds all
piece hits of all items in one pass over a text; around each hit, Myers' bit-parallel algorithm gives the
smallest edit distance of the whole item to any passage there, unless the window shares too few trigrams
with the item for its budget (each edit spoils three at most).

Texts and items are compared as their words in lower case, parted by single blanks; positions count
characters of that form.  A null text is empty; null or blank items match nothing; items too short to
give ``min_piece`` characters to each piece get a smaller budget; repeated rows match each; empty tables
give no rows.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bound_batches


@dataclass(frozen=True)
class MatchSpec:
    """``block_chars``: items are broadcast in blocks of about so many characters."""

    rate: float = 0.08
    min_piece: int = 8
    block_chars: int = 4_000_000


_WORDS = re.compile(r"\w+")


def normal(text: str | None) -> str:
    """Lower case, words parted by single blanks: case, signs and white space do not count as edits."""
    return " ".join(_WORDS.findall((text or "").lower()))


def budget(m: int, spec: MatchSpec) -> int:
    return max(0, min(int(spec.rate * m), m // spec.min_piece - 1))


def pieces(item: str, k: int) -> list[tuple[int, int]]:
    """(start, end) of k + 1 pieces of nearly equal length."""
    cuts = [len(item) * i // (k + 1) for i in range(k + 2)]
    return list(zip(cuts[:-1], cuts[1:], strict=True))


def myers(pattern: str, text: str, most: int) -> tuple[int, int] | None:
    """(distance, end) of the best occurrence of ``pattern`` anywhere in ``text``, first of equals; None above ``most``.

    One column of the edit matrix is two bit vectors of vertical differences; a text character costs a
    few operations on whole integers.
    """
    m = len(pattern)
    where: dict[str, int] = {}
    for i, ch in enumerate(pattern):
        where[ch] = where.get(ch, 0) | 1 << i
    mask, top = (1 << m) - 1, 1 << (m - 1)
    plus, minus, distance, best = mask, 0, m, None
    for end, ch in enumerate(text, 1):
        eq = where.get(ch, 0)
        vertical = eq | minus
        eq = (((eq & plus) + plus) ^ plus) | eq
        up, down = minus | (~(eq | plus) & mask), plus & eq
        if up & top:
            distance += 1
        elif down & top:
            distance -= 1
        up, down = (up << 1) & mask, (down << 1) & mask
        plus, minus = down | (~(vertical | up) & mask), up & vertical
        if distance <= most and (best is None or distance < best[0]):
            best = (distance, end)
            if distance == 0:
                break
    return best


class Matcher:
    """Finds items of one block in texts."""

    def __init__(self, items: list[tuple[int, str]], spec: MatchSpec):
        import ahocorasick

        self.items = [(i, n, budget(len(n), spec)) for i, t in items if (n := normal(t))]
        self.grams = [({n[i : i + 3] for i in range(len(n) - 2)}, len(n) - 2 - 3 * k) for _, n, k in self.items]
        self.automaton, at = ahocorasick.Automaton(), {}
        for j, (_, text, k) in enumerate(self.items):
            for a, b in pieces(text, k):
                at.setdefault(text[a:b], []).append((j, b))
        for word, places in at.items():
            self.automaton.add_word(word, places)
        if at:
            self.automaton.make_automaton()
        self.some = bool(at)

    def matches(self, text: str | None, first: bool = False) -> list[tuple[int, int, int, int]]:
        """(item id, distance, start, end) of the best passage of each item; one item at most if ``first``."""
        if not text or not self.some:
            return []
        t = normal(text)
        around: dict[int, list[list[int]]] = {}
        for end, places in self.automaton.iter(t):
            for j, b in places:
                k, m = self.items[j][2], len(self.items[j][1])
                lo = end + 1 - b - k
                spans = around.setdefault(j, [])
                if spans and lo <= spans[-1][1] - m:  # the windows share most of a passage
                    spans[-1][1] = max(spans[-1][1], lo + m + 2 * k)
                    spans[-1][0] = min(spans[-1][0], lo)
                else:
                    spans.append([lo, lo + m + 2 * k])
        found = []
        for j, spans in around.items():
            item, word, k = self.items[j]
            best = None
            for lo, hi in spans:
                lo = max(0, lo)
                window, (grams, shared) = t[lo:hi], self.grams[j]
                if shared > 0 and sum([window[i : i + 3] in grams for i in range(len(window) - 2)]) < shared:
                    continue
                hit = myers(word, window, k if best is None else best[0] - 1)
                if hit:
                    best = (hit[0], lo + hit[1])
                    if hit[0] == 0:
                        break
            if best:
                found.append((item, best[0], max(0, best[1] - len(word)), best[1]))
                if first:
                    break
        return sorted(found, key=lambda x: (x[0] is None, x[0] or 0))


def _blocks(benchmark: DataFrame, spec: MatchSpec, item_id: str, text: str):
    """Blocks of items, each of about ``block_chars``: what is sent to the executors stays bounded."""
    items = benchmark.select(F.col(f"`{item_id}`").cast("long").alias("i"), F.col(f"`{text}`").cast("string").alias("t")).where("t is not null")
    chars = items.agg(F.sum(F.length("t"))).first()[0] or 0
    n = max(1, -(-chars // spec.block_chars))
    for b in range(n):
        part = items if n == 1 else items.where(F.pmod(F.xxhash64("i", "t"), F.lit(n)) == b)
        yield sorted(((r["i"], r["t"]) for r in part.collect()), key=lambda x: (x[0] is None, x[0] or 0, x[1]))


def find_contaminated(docs: DataFrame, benchmark: DataFrame, spec: MatchSpec = MatchSpec(), doc_id: str = "doc_id", text: str = "text", item_id: str = "item_id", item_text: str = "text") -> DataFrame:
    """``doc_id, item_id, distance, start, end``: the best passage of each item in each document that holds it."""
    bound_batches(docs.sparkSession)
    rows = docs.select(F.col(f"`{doc_id}`").cast("long").alias("d"), F.col(f"`{text}`").cast("string").alias("t"))
    schema = "doc_id long, item_id long, distance int, start int, end int"
    out = None
    for items in _blocks(benchmark, spec, item_id, item_text):
        shared = docs.sparkSession.sparkContext.broadcast(items)

        def work(batches, shared=shared):
            matcher = Matcher(shared.value, spec)
            for batch in batches:
                found = [(d, *m) for d, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True) for m in matcher.matches(t)]
                cols = zip(*found, strict=True) if found else [()] * 5
                kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int32())
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=["doc_id", "item_id", "distance", "start", "end"])

        part = rows.mapInArrow(work, schema)
        out = part if out is None else out.unionAll(part)
    return out


def decontaminate(docs: DataFrame, benchmark: DataFrame, spec: MatchSpec = MatchSpec(), text: str = "text", item_id: str = "item_id", item_text: str = "text") -> DataFrame:
    """``docs`` without the rows that hold a passage of any item; one pass per block of items, no shuffle."""
    bound_batches(docs.sparkSession)
    at, out = docs.columns.index(text), docs
    for items in _blocks(benchmark, spec, item_id, item_text):
        shared = docs.sparkSession.sparkContext.broadcast(items)

        def work(batches, shared=shared):
            matcher = Matcher(shared.value, spec)
            for batch in batches:
                yield batch.filter(pa.array([not matcher.matches(t, first=True) for t in batch.column(at).to_pylist()], pa.bool_()))

        out = out.mapInArrow(work, docs.schema)
    return out
