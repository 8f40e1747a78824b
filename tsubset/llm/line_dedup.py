"""Line dedup by an exact set-similarity join.

A line's tokens are its distinct words (ASCII case folded); two lines match when the Jaccard similarity of
their token sets is ``num/den`` (4/5) or more.  A line goes when the same set of words, or a matching one,
has occurred earlier in the corpus (by document id, then line number).

Tokens are ordered by rarity, from counts over all lines in a table of fixed size: equal tokens have equal
counts, which is all the prefix filter needs, so collisions cost time and never results.  A line of n
tokens shares one of its first ``n - ceil(0.8 n) + 1`` tokens with every match (prefix filter).  Where such
a token is frequent, it is joined with a second one from a prefix that is one longer, and so on up to four,
since matches share that many; keys thus stay selective at any size of corpus.  Lines that meet under a key
must have sizes within the ratio (length filter), enough tokens left after the shared one (positional
filter), and parity sketches no further apart than the sets may be; pairs of classes then compare wider sketches, which
travel once a class and not with every key.  What is left is verified on the words themselves.

Tokens that occur once in the corpus, as far as a bitmap of fixed size can tell, give no keys.

Only later matches are asked for, so groups of copies need no pairs: equal sets are one class, and of a
group under one key where more than ``DENSE`` pairs a row pass the filters, each row meets the ``FEW`` earliest
ones that pass (of a group beyond ``GROUP`` rows the earliest one and the one before it); rows that have more
and are still in doubt meet their whole group afterwards.

Null texts are empty; empty lines have no tokens and stay; lines of fewer than four tokens match equal sets
only; rows that share a ``doc_id`` are reported as one document; a null ``doc_id`` comes first; an empty
table gives no rows.
"""

from __future__ import annotations

import hashlib
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import Scratch, bound_batches

NUM, DEN = 4, 5
TABLE_BITS = 22
CHUNKS = 16
SEEN_BITS = 26
FREQUENT = 4096
GROUP = 4096
#: Rows of whole groups that are compared at a time.
ROWS = 200_000
#: Longer words are hashed one by one.
LONG_WORD = 64
DENSE = 2
FEW = 4
LEVELS = 4
PIECE = 1 << 20
MAX_SIZE = (1 << 16) - 1
#: Lines (4 bytes each, and 8 a document) whose numbers may be broadcast to pick them from texts.
BROADCAST_LINES = 2_000_000
_SEED = np.uint64(0x9E3779B97F4A7C15)
_MASK = np.array([(1 << 8 * k) - 1 for k in range(9)], np.uint64)
_M1, _M2 = np.uint64(0xFF51AFD7ED558CCD), np.uint64(0xC4CEB9FE1A85EC53)
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(33))) * _M1
    x = (x ^ (x >> np.uint64(29))) * _M2
    return x ^ (x >> np.uint64(32))


def tokenise(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Token hashes of all lines of all texts: ``hash, line`` per token, ``text, line number`` per line.

    Words are read eight bytes at a time, all words at once, and mixed after each step; no word is cut out.
    """
    joined = b"\n".join(texts)
    b = _LOWER[np.frombuffer(joined, np.uint8)]
    ends = np.cumsum(np.array([len(t) + 1 for t in texts], np.int64))
    breaks = b == 10
    n_lines = int(breaks.sum()) + 1 if texts else 0
    newline = np.flatnonzero(breaks)
    starts = np.concatenate([[0], newline + 1])[:n_lines]
    text_of_line = np.searchsorted(ends, starts, side="right")
    first = np.concatenate([[0], ends[:-1]])
    first_line = np.searchsorted(starts, first)
    number = np.arange(n_lines) - first_line[text_of_line] if n_lines else np.zeros(0, np.int64)
    word = np.concatenate([[False], ~_SPACE[b], [False]])
    edge = word[1:] != word[:-1]
    w0, w1 = np.flatnonzero(edge & word[1:]), np.flatnonzero(edge & word[:-1])
    if not len(w0):
        return np.zeros(0, np.uint64), np.zeros(0, np.int64), text_of_line, number
    size = w1 - w0
    eight = np.ndarray(len(b), "<u8", np.concatenate([b, np.zeros(8, np.uint8)]), strides=(1,))  # the eight bytes from each place on
    with np.errstate(over="ignore"):
        h = _mix(size.astype(np.uint64) + _SEED)
        at = np.arange(len(size))
        for o in range(0, LONG_WORD, 8):
            at = at[size[at] > o]
            if not len(at):
                break
            h[at] = _mix((h[at] ^ (eight[w0[at] + o] & _MASK[np.minimum(size[at] - o, 8)])) + _SEED)
    for i in np.flatnonzero(size > LONG_WORD):
        h[i] = int.from_bytes(hashlib.blake2b(b[w0[i] : w1[i]].tobytes(), digest_size=8).digest(), "little")
    return h, np.searchsorted(newline, w0), text_of_line, number


def _pieces(texts: list[str | None]):
    """Runs of texts of about ``PIECE`` bytes: (first index, encoded texts)."""
    at, out, size = 0, [], 0
    for i, t in enumerate(texts):
        out.append((t or "").encode())
        size += len(out[-1])
        if size >= PIECE:
            yield at, out
            at, out, size = i + 1, [], 0
    if out:
        yield at, out


def _distinct(h: np.ndarray, line: np.ndarray, weight: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Tokens once per line; within a line by (weight, hash).

    Sorted by one packed number, then stably by line; where packing hides a difference, by all columns.
    """
    packed = h if weight is None else (np.minimum(weight, (1 << 24) - 1).astype(np.uint64) << np.uint64(40)) | (h >> np.uint64(24))
    order = np.argsort(packed)
    near = line[order]
    order = order[np.argsort(near.astype(np.uint16) if not len(near) or near.max() < 1 << 16 else near, kind="stable")]
    if weight is not None:
        p, x, y = packed[order], h[order], line[order]
        if np.any((p[1:] == p[:-1]) & (x[1:] != x[:-1]) & (y[1:] == y[:-1])):
            order = np.lexsort((h, np.minimum(weight, (1 << 24) - 1), line))
    h, line = h[order], line[order]
    keep = np.ones(len(h), bool)
    keep[1:] = (h[1:] != h[:-1]) | (line[1:] != line[:-1])
    return h[keep], line[keep]


def _classes(h: np.ndarray, line: np.ndarray, n_lines: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Two independent 64-bit hashes of each line's token set, and its size."""
    n = np.bincount(line, minlength=n_lines)
    a, b = np.zeros(n_lines, np.uint64), np.zeros(n_lines, np.uint64)
    some = np.flatnonzero(n)
    if len(some):
        starts = np.concatenate([[0], np.cumsum(n[some])[:-1]])
        with np.errstate(over="ignore"):
            a[some] = np.add.reduceat(_mix(h + np.uint64(1)), starts)
            b[some] = np.add.reduceat(_mix(h ^ np.uint64(0xA5A5A5A55A5A5A5A)), starts)
    return a.view(np.int64), b.view(np.int64), n


def _wide_sketch(h: np.ndarray, line: np.ndarray, n_lines: int) -> tuple[np.ndarray, np.ndarray]:
    """128 more parities per line, of other bits of the hashes than those of ``_sketch``."""
    high = ((h >> np.uint64(19)) & np.uint64(1)) > 0
    return tuple(_sketch(h[x] >> np.uint64(6), line[x], n_lines).view(np.int64) for x in (high, ~high))


def _lines_and_counts(docs: DataFrame) -> DataFrame:
    """A row per line that has words (doc, line, a, b, n, and its wide sketch u, v), and per task the compressed token counts by chunk."""
    schema = "doc long, line int, a long, b long, n int, u long, v long, chunk int, counts binary"
    names = [c.split()[0] for c in schema.split(", ")]
    step = (1 << TABLE_BITS) // CHUNKS

    def work(batches):
        table = np.zeros(1 << TABLE_BITS, np.int64)
        seen = np.zeros(1 << SEEN_BITS, np.uint8)  # none, one or more lines
        for batch in batches:
            ids, texts = batch.column(0).to_numpy(zero_copy_only=False), batch.column(1).to_pylist()
            for at, piece in _pieces(texts):
                h, line, text, number = tokenise(piece)
                h, line = _distinct(h, line)
                bit = np.sort((h >> np.uint64(64 - SEEN_BITS)).astype(np.uint32))
                new = np.ones(len(bit), bool)
                new[1:] = bit[1:] != bit[:-1]
                first = np.flatnonzero(new)
                times, bit = np.diff(np.append(first, len(bit))), bit[first]
                seen[bit] = np.minimum(seen[bit] + np.minimum(times, 2), 2)
                np.add.at(table, bit >> (SEEN_BITS - TABLE_BITS), times)
                a, b, n = _classes(h, line, len(text))
                u, v = _wide_sketch(h, line, len(text))
                none = pa.nulls(len(text), pa.int32())
                yield pa.RecordBatch.from_arrays([pa.array(ids[at + text]), pa.array(number.astype(np.int32)), pa.array(a), pa.array(b), pa.array(n.astype(np.int32)), pa.array(u), pa.array(v), none, pa.nulls(len(text), pa.binary())], names=names)
        if table.any():
            packed = [zlib.compress(np.minimum(table[c * step : (c + 1) * step], 2**31 - 1).astype(np.int32).tobytes(), 1) for c in range(CHUNKS)]
            bits = np.stack([np.packbits(seen >= x).reshape(CHUNKS, -1) for x in (1, 2)], 1)
            packed += [zlib.compress(x.tobytes(), 1) for x in bits]  # chunks from CHUNKS on
            no = [pa.nulls(2 * CHUNKS, t) for t in (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int64())]
            yield pa.RecordBatch.from_arrays([*no, pa.array(range(2 * CHUNKS), pa.int32()), pa.array(packed, pa.binary())], names=names)

    return docs.mapInArrow(work, schema)


def _added(parts: DataFrame) -> DataFrame:
    """Add up compressed chunks: counts are summed; of bitmaps, what two have once has been seen twice."""

    def work(batches):
        total: dict[int, np.ndarray] = {}
        for batch in batches:
            for c, raw in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                x = np.frombuffer(zlib.decompress(raw), np.int32 if c < CHUNKS else np.uint8)
                if c not in total:
                    total[c] = x.copy()
                elif c < CHUNKS:
                    total[c] = np.minimum(total[c].astype(np.int64) + x, 2**31 - 1).astype(np.int32)
                else:
                    a, b = total[c].reshape(2, -1), x.reshape(2, -1)
                    total[c] = np.concatenate([a[0] | b[0], a[1] | b[1] | (a[0] & b[0])])
        out = {c: zlib.compress(x.tobytes(), 1) for c, x in total.items()}
        yield pa.RecordBatch.from_arrays([pa.array(list(out), pa.int32()), pa.array(list(out.values()), pa.binary())], names=["chunk", "counts"])

    return parts.mapInArrow(work, "chunk int, counts binary")


def token_counts(parts: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Counts and the bitmap of tokens seen twice: of fixed size whatever the corpus; added up in two levels."""
    first = _added(parts.withColumn("__s", F.pmod(F.monotonically_increasing_id(), F.lit(8))).repartition("chunk", "__s").select("chunk", "counts"))
    rows = _added(first.repartition("chunk")).collect()
    table, twice = np.zeros((CHUNKS, (1 << TABLE_BITS) // CHUNKS), np.int32), np.zeros((CHUNKS, (1 << SEEN_BITS) // 8 // CHUNKS), np.uint8)
    for r in rows:
        raw = zlib.decompress(bytes(r["counts"]))
        if r["chunk"] < CHUNKS:
            table[r["chunk"]] = np.frombuffer(raw, np.int32)
        else:
            twice[r["chunk"] - CHUNKS] = np.frombuffer(raw, np.uint8).reshape(2, -1)[1]
    return table.ravel(), twice.ravel()


def line_keys(h: np.ndarray, line: np.ndarray, n: np.ndarray, weight: np.ndarray, lines_in_all: int, twice: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """``key, line, position, tokens`` from tokens that are ordered within lines: how many a key is made of, and where its last one is.

    How many depends on the tokens alone, so the first shared tokens of two lines give both the same key.
    """
    begin = np.concatenate([[0], np.cumsum(n)[:-1]])
    pos = np.arange(len(h)) - begin[line]
    prefix = n - -(-n * NUM // DEN) + 1
    at = np.flatnonzero((pos < prefix[line]) & (n[line] >= LEVELS))
    if twice is not None:  # a token of one line alone is shared with none
        bit = (h[at] >> np.uint64(64 - SEEN_BITS)).astype(np.int64)
        at = at[(twice[bit >> 3] >> (7 - (bit & 7)).astype(np.uint8)) & 1 > 0]
    key, est = _mix(h[at]), weight[at].astype(np.float64)
    out = []
    for level in range(1, LEVELS + 1):
        done = (est <= FREQUENT) | (level == LEVELS)
        out.append((key[done], line[at[done]], pos[at[done]], np.full(int(done.sum()), level)))
        at, key, est = at[~done], key[~done], est[~done]
        if not len(at):
            break
        # every later token of a prefix that is one longer
        more = prefix[line[at]] + level - 1 - pos[at]
        more = np.minimum(more, n[line[at]] - 1 - pos[at])
        src = np.repeat(np.arange(len(at)), more)
        nxt = at[src] + 1 + np.arange(len(src)) - np.repeat(np.cumsum(more) - more, more)
        with np.errstate(over="ignore"):
            key = _mix(key[src] * np.uint64(3) + h[nxt])
        est = est[src] * weight[nxt] / lines_in_all
        at = nxt
    return tuple(np.concatenate(c) for c in zip(*out, strict=True)) if out else (np.zeros(0, np.uint64), *(np.zeros(0, np.int64) for _ in range(3)))


def _sketch(h: np.ndarray, line: np.ndarray, n_lines: int) -> np.ndarray:
    """64 parities per line: each token flips one bit, so sets differ in at least as many tokens as sketches in bits."""
    bit = np.uint64(1) << ((h >> np.uint64(7)) & np.uint64(63))
    out = np.zeros(n_lines, np.uint64)
    n = np.bincount(line, minlength=n_lines)
    some = np.flatnonzero(n)
    if len(some):
        out[some] = np.bitwise_xor.reduceat(bit, np.concatenate([[0], np.cumsum(n[some])[:-1]]))
    return out


def _keys(docs: DataFrame, table, lines_in_all: int) -> DataFrame:
    """``key, a, meta, sketch``; meta packs tokens of the key, size and position. Each task sends a set of words once."""

    def work(batches):
        (weights, twice), seen = table.value, set()
        for batch in batches:
            for _, piece in _pieces(batch.column(0).to_pylist()):
                h, line, text, _ = tokenise(piece)
                h, line = _distinct(h, line, weights[(h >> np.uint64(64 - TABLE_BITS)).astype(np.int64)])
                a, _, n = _classes(h, line, len(text))
                fresh = np.zeros(len(text), bool)
                fresh[np.unique(a, return_index=True)[1]] = True
                fresh &= n >= LEVELS
                again = [x in seen for x in a[fresh].tolist()]
                seen.update(a[fresh].tolist())
                fresh[np.flatnonzero(fresh)[np.array(again, bool)]] = False
                if len(seen) > 100_000:
                    seen.clear()
                keep = fresh[line]
                w = weights[(h[keep] >> np.uint64(64 - TABLE_BITS)).astype(np.int64)]
                sketch = _sketch(h, line, len(text)).view(np.int64)
                key, kl, pos, level = line_keys(h[keep], line[keep], np.where(fresh, n, 0), w, lines_in_all, twice)
                meta = (level << 32) | (np.minimum(n[kl], MAX_SIZE) << 16) | np.minimum(pos, MAX_SIZE)
                for s in range(0, len(key), 100_000):
                    e = s + 100_000
                    yield pa.RecordBatch.from_arrays([pa.array(key[s:e].view(np.int64)), pa.array(a[kl[s:e]]), pa.array(meta[s:e]), pa.array(sketch[kl[s:e]])], names=["key", "a", "meta", "sketch"])

    return docs.select("t").mapInArrow(work, "key long, a long, meta long, sketch long")


def _size(meta: np.ndarray) -> np.ndarray:
    return (meta >> 16) & MAX_SIZE


def _may_match(m1: np.ndarray, s1: np.ndarray, m2: np.ndarray, s2: np.ndarray) -> np.ndarray:
    """Length, positional and sketch filters on metas and sketches of rows that share a key."""
    n1, n2, p1, p2 = _size(m1), _size(m2), m1 & MAX_SIZE, m2 & MAX_SIZE
    total = n1 + n2
    need = -(-total * NUM // (NUM + DEN))
    capped = (n1 == MAX_SIZE) | (n2 == MAX_SIZE)
    length = (n1 * DEN >= n2 * NUM) & (n2 * DEN >= n1 * NUM)
    # two lines meet under the key of their first shared tokens: besides these, they share what follows at most
    position = np.minimum(n1 - p1, n2 - p2) + (m1 >> 32) - 1 >= need
    near = np.bitwise_count((s1 ^ s2).view(np.uint64)) <= total - 2 * need
    return (length & position & near) | capped


def _candidates(keys: DataFrame, few: int | None = None) -> DataFrame:
    """Pairs of classes that pass the filters (``a, c``), and rows that may have more of them (``key, a, meta, sketch``).

    Rows arrive by key, then place.  Whole groups are compared by size, row i with row i - d for d = 1, 2, ...
    until the length filter ends a row; the last group waits for the rows that follow, unless it is too large already.
    Without ``few``, dense groups give their rows and no pairs.  With it, places must be those of the classes, and each
    row gives its ``few`` earliest pairs with earlier rows; a row that has more of these is given, too.
    """
    schema = "key long, a long, c long, meta long, sketch long"
    place = [] if few is None else ["doc", "line"]
    sorted_ = keys.repartition("key").sortWithinPartitions("key", *place, "a").select("key", "a", "meta", "sketch")
    names = ["key", "a", "c", "meta", "sketch"]

    def compared(cols, i, j):
        _, a, meta, sketch = cols
        ok = _may_match(meta[i], sketch[i], meta[j], sketch[j]) & (a[i] != a[j])
        return i[ok], j[ok]

    def pairs_of(a, found):
        both = np.concatenate([np.column_stack([a[i], a[j]]) for i, j in found]) if found else np.zeros((0, 2), np.int64)
        both = np.unique(np.sort(both, axis=1), axis=0)
        none = pa.nulls(len(both), pa.int64())
        return pa.RecordBatch.from_arrays([none, pa.array(both[:, 0].copy()), pa.array(both[:, 1].copy()), none, none], names=names)

    def rows_of(cols, at):
        key, a, meta, sketch = (pa.array(c[at]) for c in cols)
        return pa.RecordBatch.from_arrays([key, a, pa.nulls(len(at), pa.int64()), meta, sketch], names=names)

    def whole(cols):
        """Batches for complete groups."""
        key, a = cols[0], cols[1]
        row = np.arange(len(key))
        first = np.ones(len(key), bool)
        first[1:] = key[1:] != key[:-1]
        group = np.cumsum(first) - 1
        size = np.bincount(group)
        start = np.flatnonzero(first)[group]
        n = _size(cols[2])
        by_size = np.lexsort((n, group))
        n = n[by_size]
        at, found = np.flatnonzero((row > start) & (size[group] <= GROUP)), []
        for d in range(1, GROUP):
            at = at[row[at] - start[at] >= d]
            at = at[n[at - d] * DEN >= n[at] * NUM]  # smaller ones follow: a row that fails once fails for good
            if not len(at):
                break
            found.append(compared(cols, by_size[at], by_size[at - d]))
        if few is None:
            passed = np.bincount(np.concatenate([group[i] for i, _ in found]), minlength=len(size)) if found else np.zeros(len(size), int)
            dense = (size > GROUP) | (passed > DENSE * size)
            found = [(i[~dense[group[i]]], j[~dense[group[i]]]) for i, j in found]
            inside = np.flatnonzero(dense[group])
        else:
            i, j = (np.concatenate(x) for x in zip(*found, strict=True)) if found else (np.zeros(0, np.int64),) * 2
            i, j = np.maximum(i, j), np.minimum(i, j)
            order = np.lexsort((j, i))
            i, j = i[order], j[order]
            nth = np.arange(len(i)) - np.searchsorted(i, i)
            large = np.flatnonzero(size[group] > GROUP)
            inside = np.union1d(i[nth >= few], large)
            later = large[row[large] > start[large]]
            found = [(i[nth < few], j[nth < few]), compared(cols, later, start[later]), compared(cols, later, later - 1)]
        yield pairs_of(a, found)
        if len(inside):
            yield rows_of(cols, inside)

    def gathered(batches):
        held, n = [], 0
        for batch in batches:
            held.append([batch.column(i).to_numpy() for i in range(4)])
            n += batch.num_rows
            if n >= ROWS:
                yield [np.concatenate(c) for c in zip(*held, strict=True)]
                held, n = [], 0
        if held:
            yield [np.concatenate(c) for c in zip(*held, strict=True)]

    def work(batches):
        tail, giant = None, None  # rows of a group that may go on; of a large one its key, first and last row
        for cols in gathered(batches):
            if tail is not None:
                cols = [np.concatenate([t, c]) for t, c in zip(tail, cols, strict=True)]
            if giant is not None:
                n = int((cols[0] == giant[0][0]).sum())
                if n:
                    part = [np.concatenate([g, c[:n]]) for g, c in zip(giant, cols, strict=True)]
                    at = np.arange(2, n + 2)
                    if few is not None:
                        yield pairs_of(part[1], [compared(part, at, np.zeros_like(at)), compared(part, at, at - 1)])
                    yield rows_of(part, at)
                    giant = [np.array([p[0], p[-1]]) for p in part]
                    cols = [c[n:] for c in cols]
                if len(cols[0]):
                    giant = None
            if not len(cols[0]):
                tail = None
                continue
            other = np.flatnonzero(cols[0] != cols[0][-1])
            s = int(other[-1]) + 1 if len(other) else 0
            done, tail = [c[:s] for c in cols], [c[s:].copy() for c in cols]
            if s:
                yield from whole(done)
            if len(tail[0]) > GROUP:
                yield from whole(tail)
                giant, tail = [np.array([t[0], t[-1]]) for t in tail], None
        if tail is not None:
            yield from whole(tail)

    return sorted_.mapInArrow(work, schema)


def _sets(docs: DataFrame, wanted: DataFrame, scratch: Scratch) -> DataFrame:
    """``doc, line, a, b, words`` of the lines in ``wanted`` (doc, line): their words themselves, folded.

    Lists of wanted lines are broadcast, so that no text is shuffled, if they name few enough lines.
    """
    per_doc = scratch.write(wanted.groupBy(F.col("doc").alias("__w")).agg(F.sort_array(F.collect_set("line")).alias("lines")))
    few = (per_doc.agg(F.sum(F.size("lines"))).first()[0] or 0) <= BROADCAST_LINES
    rows = docs.join(F.broadcast(per_doc) if few else per_doc, F.col("d") == F.col("__w")).select("d", "t", "lines")

    def work(batches):
        for batch in batches:
            ids, texts, lines = (batch.column(i).to_pylist() for i in range(3))
            places, own = [], []
            for d, t, ls in zip(ids, texts, lines, strict=True):
                parts = (t or "").encode().split(b"\n")
                places += [(d, i) for i in ls]
                own += [b" ".join(parts[i].lower().split()) if i < len(parts) else b"" for i in ls]
            h, line, _, _ = tokenise(own)
            a, b, _ = _classes(*_distinct(h, line), len(own))
            docs_, at = zip(*places, strict=True) if places else ((), ())
            yield pa.RecordBatch.from_arrays([pa.array(docs_, pa.int64()), pa.array(at, pa.int32()), pa.array(a), pa.array(b), pa.array(own, pa.binary())], names=["doc", "line", "a", "b", "words"])

    return rows.mapInArrow(work, "doc long, line int, a long, b long, words binary")


def _oriented(both: DataFrame) -> DataFrame:
    """Pairs of structs ``x``, ``y`` (doc, line, a, b, n, u, v) whose wide sketches are near enough, as ``e*`` and ``l*``: the class that occurs earlier, and the later."""
    both = both.where("x <> y").where(_wide_near()).select(F.least("x", "y").alias("e"), F.greatest("x", "y").alias("l"))
    short = {"doc": "d", "line": "n", "a": "a", "b": "b"}
    return both.select(*[F.col(f"{m}.{c}").alias(m + x) for m in "el" for c, x in short.items()])


def _class_pairs(pairs_: DataFrame, classes: DataFrame, twins: DataFrame | None, scratch: Scratch) -> DataFrame:
    """Candidates ``a, c`` with their second hash and first place.

    Classes that share their first hash (``twins``) were one in the candidates: each stands for all of them,
    and they are candidates of each other.  Only classes that a pair names are joined.
    """
    both = pairs_.select("a", "c")
    both = scratch.write((both if twins is None else both.unionAll(twins.select("a", F.col("a").alias("c")))).distinct())
    ids = scratch.write(both.select("a").unionAll(both.select("c")).distinct())
    named = scratch.write(classes.join(F.broadcast(ids) if ids.count() <= BROADCAST_LINES else ids, "a", "left_semi"))
    side = lambda k, m: named.select(F.col("a").alias(k), F.struct("first.doc", "first.line", "a", "b", "first.n", "first.u", "first.v").alias(m))
    out = _oriented(both.join(side("a", "x"), "a").join(side("c", "y"), "c"))
    out = scratch.write(out if twins is None else out.distinct())
    scratch.drop(both, ids, named)
    return out


def _matches(docs: DataFrame, pairs_: DataFrame, scratch: Scratch) -> DataFrame:
    """``a, b`` of the later classes of the pairs whose sets of words do match."""
    ends = pairs_.select(F.col("ed").alias("doc"), F.col("en").alias("line")).unionAll(pairs_.select("ld", "ln")).distinct()
    sets = scratch.write(_sets(docs, ends, scratch))
    x = sets.select(F.col("a").alias("ea"), F.col("b").alias("eb"), F.col("words").alias("w1")).dropDuplicates(["ea", "eb"])
    y = sets.select(F.col("a").alias("la"), F.col("b").alias("lb"), F.col("words").alias("w2")).dropDuplicates(["la", "lb"])
    both = pairs_.select("ea", "eb", "la", "lb").join(x, ["ea", "eb"]).select("la", "lb", "w1").join(y, ["la", "lb"]).select("la", "lb", "w1", "w2")

    def work(batches):
        for batch in batches:
            ok = []
            for u, v in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                u, v = set(u.split()), set(v.split())
                ok.append(len(u & v) * (NUM + DEN) >= NUM * (len(u) + len(v)))
            yield pa.RecordBatch.from_arrays(batch.select([0, 1]).filter(pa.array(ok, pa.bool_())).columns, names=["a", "b"])

    out = scratch.write(both.mapInArrow(work, "a long, b long").distinct())
    scratch.drop(sets)
    return out


def _later(docs: DataFrame, pairs_: DataFrame, scratch: Scratch) -> DataFrame:
    """Classes that match an earlier one: each tries its earliest candidate, those that fail try all the others."""
    key = ["la", "lb"]
    one = pairs_.groupBy(*key).agg(F.min(F.struct("ed", "en", "ea", "eb", "ld", "ln")).alias("m")).select(*key, "m.*")
    done = _matches(docs, one, scratch)
    rest = pairs_.join(done, (F.col("la") == F.col("a")) & (F.col("lb") == F.col("b")), "left_anti")
    rest = scratch.write(rest.join(one.select("la", "lb", "ea", "eb"), ["la", "lb", "ea", "eb"], "left_anti"))
    if not rest.isEmpty():
        done = scratch.write(done.unionAll(_matches(docs, rest, scratch)).distinct())
    scratch.drop(pairs_)
    scratch.free()
    return done


def duplicate_lines(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """``doc, line, removed`` of every line that has words, ``doc`` with null as the smallest number."""
    bound_batches(docs.sparkSession)
    scratch = Scratch(docs.sparkSession)
    base = docs.select(F.coalesce(F.col(f"`{doc_id}`").cast("long"), F.lit(-(2**63))).alias("d"), F.coalesce(F.col(f"`{text}`").cast("string"), F.lit("")).alias("t"))
    both = scratch.write(_lines_and_counts(base))
    of_line = both.where("doc IS NOT NULL")
    table = docs.sparkSession.sparkContext.broadcast(token_counts(both.where("doc IS NULL").select("chunk", "counts")))
    lines = scratch.write(of_line.select("doc", "line", "a", "b", "n"))
    classes = scratch.write(of_line.where("n > 0").groupBy("a", "b").agg(F.min(F.struct("doc", "line", "n", "u", "v")).alias("first")))
    scratch.drop(both)
    scratch.free()
    found = scratch.write(_candidates(_keys(base, table, max(1, lines.count()))))
    scratch.free()
    twins = scratch.write(classes.groupBy("a").count().where("count > 1").select("a"))
    twins = None if twins.isEmpty() else twins
    later = _later(base, _class_pairs(found.where("key IS NULL"), classes, twins, scratch), scratch)
    open_ = found.where("key IS NOT NULL")
    if not open_.isEmpty():
        later = _settle(base, open_, later, classes, twins, scratch)
    scratch.drop(found)
    gone = scratch.write(later.select(F.col("a").alias("ga"), F.col("b").alias("gb")))
    gone = F.broadcast(gone) if gone.count() <= BROADCAST_LINES else gone
    kept = classes.join(gone, (F.col("a") == F.col("ga")) & (F.col("b") == F.col("gb")), "left_anti")
    kept = kept.select(F.col("first.doc").alias("kd"), F.col("first.line").alias("kl"), F.col("a").alias("ka"), F.col("b").alias("kb"), F.lit(True).alias("kept"))
    # by place and class: a line that repeats a million times is no hot key here
    here = (F.col("doc") == F.col("kd")) & (F.col("line") == F.col("kl")) & (F.col("a") == F.col("ka")) & (F.col("b") == F.col("kb"))
    j = lines.join(kept, here & (F.col("n") > 0), "left")
    out = scratch.write(j.select("doc", "line", ((F.col("n") > 0) & F.col("kept").isNull()).alias("removed")))
    scratch.keep(out)
    scratch.free()
    return out


def _wide_near() -> Column:
    """Wide sketches of ``x`` and ``y`` are no further apart than sets of these sizes may be."""
    total = F.col("x.n") + F.col("y.n")
    apart = F.bit_count(F.col("x.u").bitwiseXOR(F.col("y.u"))) + F.bit_count(F.col("x.v").bitwiseXOR(F.col("y.v")))
    return apart <= total - 2 * F.ceil(total * NUM / (NUM + DEN))


def _near() -> Column:
    """The filters of ``_may_match``, on columns of two sides."""
    n = lambda m: F.shiftright(m, 16).bitwiseAND(F.lit(MAX_SIZE))
    left = lambda m: n(m) - F.col(m).bitwiseAND(F.lit(MAX_SIZE))
    total = n("xm") + n("ym")
    need = F.ceil(total * NUM / (NUM + DEN))
    near = (F.bit_count(F.col("xs").bitwiseXOR(F.col("ys"))) <= total - 2 * need) & (n("xm") * DEN >= n("ym") * NUM) & (n("ym") * DEN >= n("xm") * NUM)
    position = F.least(left("xm"), left("ym")) + F.shiftright("xm", 32) - 1 >= need
    return (near & position) | (n("xm") == MAX_SIZE) | (n("ym") == MAX_SIZE)


def _settle(base: DataFrame, open_: DataFrame, later: DataFrame, classes: DataFrame, twins: DataFrame | None, scratch: Scratch) -> DataFrame:
    """Rows of dense groups meet the earliest ones that pass; those that have more and are in doubt meet their whole groups.

    A group's rows are dealt into slots, so that no task holds a large one; every row in doubt goes to each slot of
    its group once.
    """
    rows = scratch.write(open_.select("key", "a", "meta", "sketch").distinct())
    ids = rows.select("a").distinct()
    ids = scratch.write(ids)
    first = classes.join(F.broadcast(ids) if ids.count() <= BROADCAST_LINES else ids, "a", "left_semi").groupBy("a").agg(F.min("first").alias("f"))
    near = scratch.write(_candidates(rows.join(first, "a").select("key", "a", "meta", "sketch", "f.doc", "f.line"), FEW))
    found = _later(base, _class_pairs(near.where("key IS NULL"), classes, twins, scratch), scratch)
    later = scratch.write(later.unionAll(found).distinct())
    doubt = near.where("key IS NOT NULL").select("key", "a", "meta", "sketch")
    settled = scratch.write(later.select("a").distinct() if twins is None else later.join(twins, "a", "left_anti").select("a").distinct())
    unsure = scratch.write(doubt.join(F.broadcast(settled) if settled.count() <= BROADCAST_LINES else settled, "a", "left_anti"))
    scratch.drop(settled, ids, near)
    if unsure.isEmpty():
        scratch.drop(unsure, rows)
        return later
    slots = scratch.write(rows.groupBy("key").agg(F.ceil(F.count(F.lit(1)) / GROUP).cast("int").alias("slots")))
    dealt = rows.join(slots.withColumnRenamed("key", "sk"), F.col("key") == F.col("sk")).withColumn("slot", F.pmod(F.xxhash64("a"), F.col("slots")).cast("int"))
    x = dealt.select(F.col("key").alias("xk"), F.col("slot").alias("xn"), F.col("a").alias("c"), F.col("meta").alias("xm"), F.col("sketch").alias("xs"))
    y = unsure.withColumnsRenamed({"meta": "ym", "sketch": "ys"}).join(slots.withColumnRenamed("key", "sk"), F.col("key") == F.col("sk"))
    y = y.withColumn("slot", F.explode(F.sequence(F.lit(0), F.col("slots") - 1)))
    rest = y.join(x, (F.col("key") == F.col("xk")) & (F.col("slot") == F.col("xn")) & (F.col("a") != F.col("c")) & _near())
    rest = rest.select(F.least("a", "c").alias("a"), F.greatest("a", "c").alias("c"))
    out = scratch.write(later.unionAll(_later(base, _class_pairs(rest, classes, twins, scratch), scratch)).distinct())
    scratch.drop(unsure, rows)
    return out


def line_dedup(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """``doc_id, n_lines, n_removed, removed``: numbers of the lines that go, as a list in order."""
    d = duplicate_lines(docs, doc_id, text)
    g = d.groupBy("doc").agg(F.count(F.lit(1)).alias("n_lines"), F.count_if("removed").alias("n_removed"), F.sort_array(F.collect_set(F.when(F.col("removed"), F.col("line")))).alias("removed"))
    return g.select(F.when(F.col("doc") != -(2**63), F.col("doc")).alias("doc_id"), "n_lines", "n_removed", "removed")


def remove_lines(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """``docs`` with the texts that are left; rows of a null id stay as they are."""
    cols = docs.columns
    gone = line_dedup(docs, doc_id, text).where("n_removed > 0").select(F.col("doc_id").alias("__d"), F.col("removed").alias("__r"))
    j = docs.join(gone, F.col(f"`{doc_id}`") == F.col("__d"), "left")
    kept = F.filter(F.split(f"`{text}`", "\n", -1), lambda x, i: ~F.array_contains("__r", i))
    new = F.when(F.col("__r").isNull(), F.col(f"`{text}`")).otherwise(F.array_join(kept, "\n"))
    return j.select(*[new.alias(c) if c == text else F.col(f"`{c}`") for c in cols])
