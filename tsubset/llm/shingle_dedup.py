"""Near-dedup of whole texts by an exact join of shingle sets.

A text's set holds the hashes of its runs of five words (a shorter text is one run); two texts are near copies
when the Jaccard similarity of their sets is 4/5 or more, and one document of each component of near copies
stays.  Equal sets are one class from the start.

Shingles are ordered by rarity, from counts in a table of fixed size; any order is right as long as all sets
use the same one, so collisions in the table cost time and never results.  Two sets of that similarity share
one of the first ``n - ceil(0.8 n) + 1`` shingles of each (prefix filter), and are compared on their whole sets.

A first round compares the classes whose SimHash fingerprints multi-index hashing links (``simhash_dedup.links``,
from the same shingles), all pairs under keys of up to ``SMALL`` classes that pass the length and positional filters,
and under larger keys every class with the smallest one, which is linear in the keys however many copies a text has.
Fingerprints of texts this similar may be a dozen bits apart, so what the first round links is one component each.
Only members of larger keys go on: while many components meet under them, and a round leaves three quarters of those
pairs at most, every class is compared with one more class of each key, another one under each, which is linear again
and joins what belongs together.  The last round compares all pairs that meet under a larger key, are still in different
components and have parity sketches no further apart than such sets may be: no link is lost.

Before sets are read, pairs are filtered by counts of shingles in ``BINS`` bins: sets differ in at least as many
shingles as these counts do.  What is left is dealt by its smaller class, whose set meets the others' sets there, so
that a set travels once for each pair it is the larger class of.

A null text counts as empty; texts without words are one class; null ids and repeated rows are as in
``simhash_dedup``; an empty table gives no rows.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Scratch, bound_batches
from .graph import components
from .line_dedup import CHUNKS, DEN, NUM, SEEN_BITS, TABLE_BITS, _classes, _distinct, _mix, _pieces, token_counts, tokenise
from .simhash_dedup import BROADCAST_IDS, keep_least, links, text_hash

WORDS = 5
SKETCH = 4
DISTANCE = 3
#: Segments of a fingerprint: balls of radius 1, 0 and 0.
SEGMENTS = 3
#: Classes of a key up to which all its pairs are made at once.
SMALL = 8
#: Pairs that a task gathers before it sends each of them once.
PAIRS = 200_000
BINS = 128
#: Sets that meet the set of one smaller class at one place.
SLOT = 64
#: Pairs a row of open keys above which components are settled in linear rounds before all pairs are made.
CROWDED = 2
_LOW = (1 << 32) - 1
_SKETCH = [f"s{i}" for i in range(SKETCH)]


def shingles(texts: list[bytes], width: int = WORDS) -> tuple[np.ndarray, np.ndarray]:
    """``hash, text`` of every run of ``width`` words, or of all words of a shorter text."""
    h, line, text_of_line, _ = tokenise(texts)
    text = text_of_line[line]
    m = np.bincount(text, minlength=len(texts))
    end = np.cumsum(m)
    number = np.arange(len(h)) - (end - m)[text]
    at = np.flatnonzero(number < np.maximum(m - width + 1, 1)[text])
    stop, acc = end[text[at]], _mix(h[at])
    with np.errstate(over="ignore"):
        for o in range(1, width):
            inside = at + o < stop
            acc[inside] = _mix(acc[inside] * np.uint64(3) + h[at[inside] + o])
    return acc, text[at]


def _sketches(h: np.ndarray, text: np.ndarray, n_texts: int) -> np.ndarray:
    """64 parities a word, ``SKETCH`` words a text: sets differ in at least as many shingles as sketches in bits."""
    bit = ((h >> np.uint64(7)) % np.uint64(64 * SKETCH)).astype(np.int64)
    odd = np.bincount(text * 64 * SKETCH + bit, minlength=n_texts * 64 * SKETCH).reshape(n_texts, -1) & 1
    return np.packbits(odd.astype(np.uint8), axis=1).view(np.int64)


def _bins(h: np.ndarray, text: np.ndarray, n_texts: int) -> pa.Array:
    """``BINS`` counts of a text's shingles, up to 255, as bytes."""
    counts = np.bincount(text * BINS + ((h >> np.uint64(20)) % np.uint64(BINS)).astype(np.int64), minlength=n_texts * BINS)
    data = np.minimum(counts, 255).astype(np.uint8).tobytes()
    return pa.Array.from_buffers(pa.binary(), n_texts, [None, pa.py_buffer((np.arange(n_texts + 1) * BINS).astype(np.int32).tobytes()), pa.py_buffer(data)])


def _fingerprints(h: np.ndarray, text: np.ndarray, n_texts: int) -> np.ndarray:
    """SimHash of each text's distinct shingles: bits that more than half of them set."""
    ones, n = np.zeros((n_texts, 64), np.int64), np.bincount(text, minlength=n_texts)
    some = np.flatnonzero(n)
    if len(some):
        bits = np.unpackbits(h.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        ones[some] = np.add.reduceat(bits, np.concatenate([[0], np.cumsum(n[some])[:-1]]), axis=0, dtype=np.int64)
    return np.packbits(2 * ones > n[:, None], axis=1, bitorder="little").view("<i8").ravel()


def _rows(docs: DataFrame, doc_id: str, text: str) -> DataFrame:
    bound_batches(docs.sparkSession)
    return docs.select(F.col(f"`{doc_id}`").cast("long").alias("doc_id"), F.col(f"`{text}`").cast("string").alias("text"), text_hash(text).alias("th"))


def _classes_and_counts(rows: DataFrame) -> DataFrame:
    """``doc_id, th, a, fp, n, bins`` and the sketch of every row, and per task the compressed shingle counts by chunk."""
    step = (1 << TABLE_BITS) // CHUNKS

    def work(batches):
        names, table = ["doc_id", "th", "a", "fp", "n", "bins", "chunk", "counts", *_SKETCH], np.zeros(1 << TABLE_BITS, np.int64)
        for batch in batches:
            ids, hashes = batch.column(0), batch.column(2)
            for at, piece in _pieces(batch.column(1).to_pylist()):
                h, text = _distinct(*shingles(piece))
                np.add.at(table, (h >> np.uint64(64 - TABLE_BITS)).astype(np.int64), 1)
                fp = _fingerprints(h, text, len(piece))
                a, _, n = _classes(h, text, len(piece))
                k = len(piece)
                yield pa.RecordBatch.from_arrays([ids.slice(at, k), hashes.slice(at, k), pa.array(a), pa.array(fp), pa.array(n), _bins(h, text, k), pa.nulls(k, pa.int32()), pa.nulls(k, pa.binary()), *map(pa.array, np.ascontiguousarray(_sketches(h, text, k).T))], names=names)
        if table.any():
            packed = [zlib.compress(np.minimum(table[c * step : (c + 1) * step], 2**31 - 1).astype(np.int32).tobytes(), 1) for c in range(CHUNKS)]
            yield pa.RecordBatch.from_arrays([*[pa.nulls(CHUNKS, pa.int64())] * 5, pa.nulls(CHUNKS, pa.binary()), pa.array(range(CHUNKS), pa.int32()), pa.array(packed, pa.binary()), *[pa.nulls(CHUNKS, pa.int64())] * SKETCH], names=names)

    return rows.mapInArrow(work, "doc_id long, th long, a long, fp long, n long, bins binary, chunk int, counts binary" + "".join(f", {c} long" for c in _SKETCH))


def _keys(rows: DataFrame, table) -> DataFrame:
    """``key, a, meta`` of every prefix shingle of every class; meta packs size and position."""

    def work(batches):
        weights, seen = table.value, set()
        for batch in batches:
            for _, piece in _pieces(batch.column(1).to_pylist()):
                h, text = shingles(piece)
                h, text = _distinct(h, text, weights[(h >> np.uint64(64 - TABLE_BITS)).astype(np.int64)])
                a, _, n = _classes(h, text, len(piece))
                fresh = np.zeros(len(piece), bool)
                fresh[np.unique(a, return_index=True)[1]] = True
                fresh &= np.array([x not in seen for x in a.tolist()], bool)  # a task sends a class once
                seen.update(a.tolist())
                if len(seen) > 500_000:
                    seen.clear()
                pos = np.arange(len(h)) - (np.cumsum(n) - n)[text]
                at = np.flatnonzero(fresh[text] & (pos < (n - -(-n * NUM // DEN) + 1)[text]))
                meta = (n[text[at]] << 32) | pos[at]
                for s in range(0, len(at), 100_000):
                    some = at[s : s + 100_000]
                    yield pa.RecordBatch.from_arrays([pa.array(h[some].view(np.int64)), pa.array(a[text[some]]), pa.array(meta[s : s + 100_000])], names=["key", "a", "meta"])

    return rows.mapInArrow(work, "key long, a long, meta long")


def _met(keys: DataFrame) -> DataFrame:
    """Pairs ``a, b`` of classes that meet under a key and may be near, and the members ``key, a, meta`` of keys of over ``SMALL`` classes.

    Of such a key each class is paired with the smallest one, its hub, alone.
    """
    names = ["key", "a", "meta", "b"]

    def may_match(m1, m2):
        n1, n2, p1, p2 = m1 >> 32, m2 >> 32, m1 & _LOW, m2 & _LOW
        return (n1 * DEN >= n2 * NUM) & (n2 * DEN >= n1 * NUM) & (np.minimum(n1 - p1, n2 - p2) * (NUM + DEN) >= (n1 + n2) * NUM)

    def whole(cols, found):
        """Members of the large ones among complete keys; pairs go to ``found``."""
        key, a, meta = cols
        new = np.ones(len(key), bool)
        new[1:] = key[1:] != key[:-1]
        start = np.flatnonzero(new)
        group = np.cumsum(new) - 1
        size, nth = np.diff(np.append(start, len(key)))[group], np.arange(len(key)) - start[group]
        for d in range(1, SMALL):
            at = np.flatnonzero((nth >= d) & (size <= SMALL))
            at = at[may_match(meta[at], meta[at - d])]
            found.append((a[at], a[at - d]))
        large = np.flatnonzero(size > SMALL)
        hubs(a[large], meta[large], a[start[group[large]]], meta[start[group[large]]], found)
        return [c[large] for c in cols]

    def hubs(a, meta, hub, hub_meta, found):
        ok = (a != hub) & may_match(meta, hub_meta)
        found.append((a[ok], hub[ok] if np.ndim(hub) else np.full(int(ok.sum()), hub)))

    def sent(found):
        both = np.unique(np.concatenate([np.column_stack(f) for f in found]), axis=0)
        none = pa.nulls(len(both), pa.int64())
        return pa.RecordBatch.from_arrays([none, pa.array(both[:, 0].copy()), none, pa.array(both[:, 1].copy())], names=names)

    def members(cols):
        return pa.RecordBatch.from_arrays([*map(pa.array, cols), pa.nulls(len(cols[0]), pa.int64())], names=names)

    def work(batches):
        tail, giant, found = [np.zeros(0, np.int64)] * 3, None, []  # a key that may go on: its classes, or of a large one key, hub and last class
        for batch in batches:
            cols = [np.concatenate([t, batch.column(i).to_numpy()]) for i, t in enumerate(tail)]
            once = np.ones(len(cols[0]), bool)  # classes come once a key
            once[1:] = (cols[0][1:] != cols[0][:-1]) | (cols[1][1:] != cols[1][:-1])
            cols = [c[once] for c in cols]
            if giant is not None and len(cols[0]):
                more = cols[0] == giant[0]
                n = int(more.sum())
                part = [c[:n] for c in cols]
                if n and part[1][0] == giant[3]:
                    part = [c[1:] for c in part]
                if len(part[0]):
                    hubs(part[1], part[2], giant[1], giant[2], found)
                    yield members(part)
                    giant = (*giant[:3], part[1][-1])
                cols = [c[n:] for c in cols]
                if len(cols[0]):
                    giant = None
            if len(cols[0]):
                s = int(np.searchsorted(cols[0], cols[0][-1]))
                tail = [c[s:].copy() for c in cols]
                if s and len((large := whole([c[:s] for c in cols], found))[0]):
                    yield members(large)
                if len(tail[0]) > SMALL:
                    yield members(whole(tail, found))
                    giant = tail[0][0], tail[1][0], tail[2][0], tail[1][-1]
                    tail = [np.zeros(0, np.int64)] * 3
            else:
                tail = [np.zeros(0, np.int64)] * 3
            if sum(len(f[0]) for f in found) > PAIRS:
                yield sent(found)
                found = []
        if len(tail[0]):
            whole(tail, found)
        if found:
            yield sent(found)

    return keys.repartition("key").sortWithinPartitions("key", "a").mapInArrow(work, "key long, a long, meta long, b long")


def _may_match(m1: Column, m2: Column) -> Column:
    """Length and positional filters: under the first shingle that two sets share, each has enough left."""
    n1, n2 = F.shiftright(m1, 32), F.shiftright(m2, 32)
    p1, p2 = m1.bitwiseAND(F.lit(_LOW)), m2.bitwiseAND(F.lit(_LOW))
    length = (n1 * DEN >= n2 * NUM) & (n2 * DEN >= n1 * NUM)
    return length & (F.least(n1 - p1, n2 - p2) * (NUM + DEN) >= (n1 + n2) * NUM)


def _near(x: str, y: str) -> Column:
    """Sketches are no further apart than sets of these sizes may be."""
    total = F.shiftright(F.col(f"{x}.meta"), 32) + F.shiftright(F.col(f"{y}.meta"), 32)
    apart = sum((F.bit_count(F.col(f"{x}.{c}").bitwiseXOR(F.col(f"{y}.{c}"))) for c in _SKETCH[1:]), F.bit_count(F.col(f"{x}.s0").bitwiseXOR(F.col(f"{y}.s0"))))
    return apart * (NUM + DEN) <= total * (DEN - NUM)


def _close(pairs: DataFrame, classes: DataFrame) -> DataFrame:
    """Those of ``a, b`` whose sizes and counts in bins are no further apart than near sets may be."""
    x = classes.select("a", F.col("n").alias("na"), F.col("bins").alias("ba"))
    y = classes.select(F.col("a").alias("b"), F.col("n").alias("nb"), F.col("bins").alias("bb"))
    both = pairs.select("a", "b").join(x, "a").join(y, "b").select("a", "b", "na", "nb", "ba", "bb")

    def work(batches):
        for batch in batches:
            total = batch.column(2).to_numpy() + batch.column(3).to_numpy()
            u, v = (np.frombuffer(b"".join(batch.column(i).to_pylist()), np.uint8).reshape(-1, BINS).astype(np.int16) for i in (4, 5))
            ok = np.abs(u - v).sum(axis=1) * (NUM + DEN) <= total * (DEN - NUM)
            yield pa.RecordBatch.from_arrays(batch.select([0, 1]).filter(pa.array(ok)).columns, names=["a", "b"])

    return both.mapInArrow(work, "a long, b long")


def _sets(rows: DataFrame, wanted: DataFrame) -> DataFrame:
    """``a, s`` and the columns of the ``wanted`` classes (``node, least`` and more) with their shingles, read from a document of each."""
    few = wanted.count() <= BROADCAST_IDS
    ids = wanted.select(F.col("least").alias("__id")).where("__id IS NOT NULL").distinct()
    of = rows.join(F.broadcast(ids) if few else ids, F.col("doc_id") == F.col("__id"), "left_semi")
    if not wanted.where("least IS NULL").isEmpty():
        of = of.unionByName(rows.where("doc_id IS NULL"))

    def work(batches):
        seen = set()
        for batch in batches:
            for _, piece in _pieces(batch.column(1).to_pylist()):
                h, text = _distinct(*shingles(piece))
                a, _, n = _classes(h, text, len(piece))
                fresh = np.zeros(len(piece), bool)
                fresh[np.unique(a, return_index=True)[1]] = True
                fresh &= np.array([x not in seen for x in a.tolist()], bool)  # ids or rows may be repeated
                seen.update(a.tolist())
                if len(seen) > 500_000:
                    seen.clear()
                offsets = np.concatenate([[0], np.cumsum(n[fresh])]).astype(np.int32)
                yield pa.RecordBatch.from_arrays([pa.array(a[fresh]), pa.ListArray.from_arrays(pa.array(offsets), pa.array(h[fresh[text]].view(np.int64)))], names=["a", "s"])

    return of.mapInArrow(work, "a long, s array<long>").join(F.broadcast(wanted) if few else wanted, F.col("a") == F.col("node"))


def _verified(pairs: DataFrame, rows: DataFrame, classes: DataFrame, scratch: Scratch) -> DataFrame:
    """Those of ``a, b`` whose whole sets are similar enough; ``b`` is where the set of ``a`` meets that of ``b``."""
    close = scratch.write(_close(pairs, classes))
    scratch.free()
    slots = close.groupBy("b").agg(F.ceil(F.count(F.lit(1)) / SLOT).cast("int").alias("slots"))
    later = close.join(slots, "b").select(F.col("a").alias("node"), F.col("b").alias("hub"), F.pmod(F.xxhash64("a"), "slots").cast("int").alias("slot"), F.lit(1).alias("turn"))
    first = slots.select(F.col("b").alias("node"), F.col("b").alias("hub"), F.explode(F.sequence(F.lit(0), F.col("slots") - 1)).alias("slot"), F.lit(0).alias("turn"))
    wanted = scratch.write(later.unionAll(first).join(classes.select(F.col("a").alias("node"), "least"), "node"))
    sets = _sets(rows, wanted).select("hub", "slot", "turn", "a", "s").repartition("hub", "slot").sortWithinPartitions("hub", "slot", "turn")

    def work(batches):
        at = None
        for batch in batches:
            place = list(zip(*(batch.column(i).to_pylist() for i in range(4)), strict=True))
            s = batch.column(4)
            values, ends = s.values.to_numpy(), s.offsets.to_numpy()
            out = []
            for i, (hub, slot, turn, a) in enumerate(place):
                own = values[ends[i] : ends[i + 1]]
                if turn == 0:
                    at, first = (hub, slot), own
                elif at == (hub, slot):
                    total = len(own) + len(first)
                    if len(np.intersect1d(own, first, assume_unique=True)) * (NUM + DEN) >= total * NUM:
                        out.append((a, hub))
            yield pa.RecordBatch.from_arrays([pa.array([x[k] for x in out], pa.int64()) for k in (0, 1)], names=["a", "b"])

    out = scratch.write(sets.mapInArrow(work, "a long, b long").distinct())
    scratch.drop(close, wanted)
    scratch.free()
    return out


def _by_fingerprint(classes: DataFrame, hubs: DataFrame) -> DataFrame:
    """``a, b``: classes of one fingerprint with the smallest of them, and the smallest ones (``fp, hub``) of linked fingerprints."""
    alike = classes.join(hubs, "fp").where(F.col("a") != F.col("hub")).select("a", F.col("hub").alias("b"))
    near = links(hubs, DISTANCE, SEGMENTS).distinct()
    x, y = (hubs.select(F.col("fp").alias(k), F.col("hub").alias(c)) for k, c in (("a", "x"), ("b", "y")))
    return alike.unionAll(near.join(x, "a").join(y, "b").select(F.col("x").alias("a"), F.col("y").alias("b")))


def _placed(members: DataFrame, roots: DataFrame) -> DataFrame:
    """Members of keys with the component that each class is in so far."""
    return members.join(roots, F.col("a") == F.col("node"), "left").select(*members.columns, F.coalesce("root", "a").alias("root"))


def _open(placed: DataFrame) -> DataFrame:
    """Members of the keys under which more than one component meets."""
    several = placed.groupBy("key").agg(F.min("root").alias("r0"), F.max("root").alias("r1")).where("r0 <> r1").select("key")
    return placed.join(several, "key", "left_semi")


def _crowd(rest: DataFrame) -> tuple[float, float]:
    """Rows of open keys, and pairs of classes of different components under them, counted without making the pairs."""
    of_root = rest.groupBy("key", "root").agg(F.count(F.lit(1)).cast("double").alias("n"))
    of_key = of_root.groupBy("key").agg(F.sum("n").alias("n"), F.sum(F.col("n") * F.col("n")).alias("own"))
    found = of_key.agg(F.sum("n"), F.sum((F.col("n") * F.col("n") - F.col("own")) / 2)).first()
    return found[0] or 0.0, found[1] or 0.0


def _asked(rest: DataFrame, salt: int) -> DataFrame:
    """``a, b``: every class with one class of its key, another one under each key and salt, unless they are joined or too far apart."""
    one = rest.groupBy("key").agg(F.min_by(F.struct("a", "meta", "root", *_SKETCH), F.xxhash64("key", "a", F.lit(salt))).alias("h")).select("key", "h.*")
    x, y = rest.alias("x"), one.alias("y")
    apart = (F.col("x.key") == F.col("y.key")) & (F.col("x.root") != F.col("y.root"))
    met = x.join(y, apart & _may_match(F.col("x.meta"), F.col("y.meta")) & _near("x", "y"))
    return met.select(F.greatest("x.a", "y.a").alias("a"), F.least("x.a", "y.a").alias("b")).distinct()


def _apart(rest: DataFrame) -> DataFrame:
    """``a, b``: classes of different components that meet under a key and may be near, once per key."""
    x, y = rest.alias("x"), rest.alias("y")
    met = (F.col("x.key") == F.col("y.key")) & (F.col("x.a") > F.col("y.a")) & (F.col("x.root") != F.col("y.root"))
    return x.join(y, met & _may_match(F.col("x.meta"), F.col("y.meta")) & _near("x", "y")).select(F.col("x.a").alias("a"), F.col("y.a").alias("b"))


def _settled(met: DataFrame, tried: DataFrame, edges: DataFrame, rows: DataFrame, classes: DataFrame, scratch: Scratch) -> DataFrame:
    """``edges`` and those that are left under large keys."""
    placed = scratch.write(_placed(met.where("key IS NOT NULL").select("key", "a", "meta"), components(edges)))
    rest = scratch.write(_open(placed).join(classes.select("a", *_SKETCH), "a"))
    scratch.drop(placed)
    scratch.free()
    salt, (n, pairs) = 0, _crowd(rest)
    while pairs > CROWDED * n:
        ask = scratch.write(_asked(rest, salt).join(tried, ["a", "b"], "left_anti"))
        found = _verified(ask, rows, classes, scratch)
        tried, salt, edges = tried.unionAll(ask), salt + 1, edges.unionAll(found)
        left = scratch.write(_open(_placed(rest.drop("root"), components(edges))))
        scratch.drop(rest)
        rest = left
        scratch.free()
        before, (n, pairs) = pairs, _crowd(rest)
        if 4 * pairs > 3 * before:  # what meets here is mostly not near
            break
    if not pairs:
        return edges
    more = scratch.write(_apart(rest).distinct().join(tried, ["a", "b"], "left_anti"))
    scratch.drop(rest)
    return edges.unionAll(_verified(more, rows, classes, scratch))


def _groups(docs: DataFrame, doc_id: str, text: str) -> DataFrame:
    """``doc_id, th, root, component_id`` of every row of ``docs``; ``th`` is a hash of its text."""
    spark, rows, scratch = docs.sparkSession, _rows(docs, doc_id, text), Scratch(docs.sparkSession)
    parts = scratch.write(_classes_and_counts(rows))
    weights, _ = token_counts(parts.where("chunk IS NOT NULL").select("chunk", "counts"))
    table = spark.sparkContext.broadcast(weights)
    of_row = parts.where("chunk IS NULL")
    of_doc = scratch.write(of_row.select("doc_id", "th", "a"))
    classes = scratch.write(of_row.groupBy("a").agg(F.min("doc_id").alias("least"), *[F.first(c).alias(c) for c in ("fp", "n", "bins", *_SKETCH)]))
    scratch.drop(parts)
    scratch.free()

    met = scratch.write(_met(_keys(rows, table)))
    scratch.free()
    hubs = scratch.write(classes.groupBy("fp").agg(F.min("a").alias("hub")))
    ordered = met.where("key IS NULL").select("a", "b").unionAll(_by_fingerprint(classes, hubs)).select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    tried = scratch.write(ordered.distinct())
    scratch.drop(hubs)
    scratch.free()
    edges = _verified(tried, rows, classes, scratch)
    if not met.where("key IS NOT NULL").isEmpty():
        edges = _settled(met, tried, edges, rows, classes, scratch)
    final = components(edges)

    member = scratch.write(classes.join(final, F.col("a") == F.col("node"), "left").select("a", "least", F.coalesce("root", "a").alias("root")))
    lowest = member.groupBy("root").agg(F.min("least").alias("component_id"))
    named = scratch.write(member.join(lowest, "root").select("a", "root", "component_id"))
    scratch.keep(of_doc, named)
    scratch.free()
    return of_doc.join(named, "a").select("doc_id", "th", "root", "component_id")


def similar(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """``doc_id, component_id`` of every row of ``docs``."""
    return _groups(docs, doc_id, text).select("doc_id", "component_id")


def deduplicate(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """``docs`` with one document of each component: the one of the smallest id."""
    return keep_least(docs, _groups(docs, doc_id, text).select("doc_id", "th", "root"), doc_id, text)
