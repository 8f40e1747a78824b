"""Top-k search, SimHash groups and line dedup against brute force."""

import random
import re
from collections import defaultdict

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from tsubset.llm import graph, line_dedup, shingle_dedup, simhash_dedup, topk_search

VEC = "vec_id long, embedding array<float>, label int"


def brute_top(rows, k=10):
    import math

    fine = {}
    for i, v, _ in rows:
        if i is not None and v is not None and all(x is not None and math.isfinite(x) for x in v):
            fine.setdefault((i, tuple(math.floor(1024.0 * float(np.float32(x))) for x in v)), None)
    out = set()
    for q, a in fine:
        if q % 100 == 0:
            best = sorted((-sum(x * y for x, y in zip(a, b)), i) for i, b in fine if i != q and len(a) == len(b))[:k]
            out |= {(q, n, i, -s) for n, (s, i) in enumerate(best, 1)}
    return out


def search(df):
    return {tuple(r) for r in topk_search.search(df, F.col("vec_id") % 100 == 0).select("query_id", "rank", "vec_id", "score").collect()}


def test_search(spark, monkeypatch):
    monkeypatch.setattr(topk_search, "STRIP", 64)
    monkeypatch.setattr(topk_search, "BLOCK", 2)
    monkeypatch.setattr(topk_search, "READ", 4)
    g = random.Random(1)
    rows = [(i, [g.gauss(0, 0.3) for _ in range(8)], 0) for i in range(420)]
    rows += [(500 + i, [0.25] * 8, 0) for i in range(40)]  # ties
    rows += [(7, None, 1), (8, [None] * 8, 1), (9, [float("nan")] * 8, 1), (10_000, [float("inf")] * 8, 1), (None, [0.1] * 8, 1), (600, [0.5] * 3, 1), (601, [0.25] * 3, 1), (700, [], 1), (1100, [3e30] * 8, 1), rows[3], rows[3]]
    rows = [r for r in rows if r[0] != 1100]
    df = spark.createDataFrame(rows, VEC).withColumn("score", F.lit("x"))
    assert search(df) == brute_top(rows)
    assert search(df.limit(0)) == set()


def test_search_of_large_numbers(spark):
    rows = [(i, [1e15 * (i % 7 - 3), 2e13], 0) for i in range(0, 60)] + [(100, [1e14, 1e14], 0)]
    df = spark.createDataFrame(rows, VEC)
    got, want = search(df), brute_top(rows)
    clip = lambda s: max(-(2**63), min(2**63 - 1, s))
    assert got == {(q, n, i, clip(s)) for q, n, i, s in want}


def test_cells_bound_scores_and_leave_few_vectors():
    g = np.random.default_rng(2)
    v = g.normal(0, 300, (4000, 64)).astype(np.int64)
    q = v[:20]
    lower, upper = topk_search.Page.of(v).bounds(q)
    exact = q @ v.T
    assert (lower <= exact).all() and (exact <= upper).all()
    floor = np.sort(lower, axis=1)[:, -10]
    assert (upper >= floor[:, None]).sum(1).max() < 400
    far = topk_search.Page.of(np.array([[2**55, 1], [-(2**60), 5]]))
    lower, upper = far.bounds(q[:, :2])
    assert np.isneginf(lower).all() and np.isposinf(upper).all()


def test_ranks_beyond_sixty_four_bits(spark, monkeypatch):
    monkeypatch.setattr(topk_search, "READ", 2)
    rows = [(i, [(-1.0) ** i * 2e14 * (i + 1), -1e12 * i, 0.5], 0) for i in range(1, 40)] + [(100, [8e15, 1e15, -3.0], 0), (200, [-8e15, 0.0, 1.0], 0)]
    got, want = search(spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")), brute_wide(rows)
    assert got == want


def brute_wide(rows, k=10):
    import math

    whole = [(i, [math.floor(1024.0 * x) for x in v]) for i, v, _ in rows]
    out = set()
    for q, a in whole:
        if q % 100 == 0:
            best = sorted((-sum(x * y for x, y in zip(a, b)), i) for i, b in whole if i != q)[:k]
            out |= {(q, n, i, max(-(2**63), min(2**63 - 1, -s))) for n, (s, i) in enumerate(best, 1)}
    return out


def brute_fp(t):
    t = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or "")
    w = re.findall(r"[^\x20\x09-\x0D]+", t)
    if not w:
        return 0
    hs = [xxhash.xxh64_intdigest(" ".join(w[i : i + 3]).encode(), 42) for i in range(max(1, len(w) - 2))]
    return sum(1 << k for k in range(64) if 2 * sum(h >> k & 1 for h in hs) > len(hs))


def components(links, nodes):
    up = {n: n for n in nodes}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in links:
        a, b = root(a), root(b)
        up[max(a, b)] = min(a, b)
    return {n: root(n) for n in nodes}


def near_texts(g, n=60):
    words = [f"w{i}" for i in range(400)]
    texts = []
    for _ in range(12):
        base = [g.choice(words) for _ in range(120)]
        for _ in range(n // 12):
            t = list(base)
            for _ in range(g.randrange(3)):
                t[g.randrange(len(t))] = g.choice(words)
            texts.append(" ".join(t))
    return texts


def test_simhash(docs, odd):
    rows = list(enumerate(near_texts(random.Random(3)), 10)) + odd + [(900, "WORD"), (901, "a b"), (902, "A\tB")]
    got = simhash_dedup.near_duplicates(docs(rows, extra=True)).collect()
    assert len(got) == len(rows)
    fps = [brute_fp(t) for _, t in rows]
    assert sorted((str(r["doc_id"]), int(r["fingerprint"], 16)) for r in got) == sorted((str(i), f) for (i, _), f in zip(rows, fps))
    distinct = sorted(set(fps))
    comp = components([(a, b) for a in distinct for b in distinct if a < b and (a ^ b).bit_count() <= 2], distinct)
    least = defaultdict(lambda: None)
    for (i, _), f in zip(rows, fps):
        if i is not None:
            least[comp[f]] = i if least[comp[f]] is None else min(i, least[comp[f]])
    assert {(r["doc_id"], int(r["fingerprint"], 16), r["component_id"]) for r in got} == {(i, f, least[comp[f]]) for (i, _), f in zip(rows, fps)}
    kept = simhash_dedup.deduplicate(docs(rows))
    ids = [r["doc_id"] for r in kept.collect()]
    assert sorted(i for i in ids if i is not None) == sorted({x for x in least.values() if x is not None}) and ids.count(None) == 2
    assert kept.columns == docs(rows).columns
    assert simhash_dedup.near_duplicates(docs([]).limit(0)).count() == 0


@pytest.mark.parametrize("distance,segments,hot", [(2, 2, None), (2, 2, 3), (0, 1, 2), (1, 2, None), (3, 2, 5), (3, 4, None), (4, 4, 2), (5, 3, None)])
def test_links_and_chains(spark, distance, segments, hot):
    g = random.Random(4)
    fps = {0, 2**64 - 1, 2**63}
    for _ in range(12):
        x = g.getrandbits(64)
        for _ in range(20):  # chains of one to four flips
            fps.add(x)
            for _ in range(g.randint(1, 4)):
                x ^= 1 << g.randrange(64)
    fps = sorted(fps)
    signed = [f - 2**64 if f >= 2**63 else f for f in fps]
    links = simhash_dedup.links(spark.createDataFrame([(f,) for f in signed], "fp long"), distance, segments, hot=hot)
    pairs = {frozenset((r["a"] % 2**64, r["b"] % 2**64)) for r in links.collect()}
    assert pairs == {frozenset((a, b)) for i, a in enumerate(fps) for b in fps[:i] if (a ^ b).bit_count() <= distance}


def test_rows_of_one_id_are_told_apart_by_their_texts(docs):
    a, b = " ".join(f"a{i}" for i in range(50)), " ".join(f"b{i}" for i in range(50))
    for op in (simhash_dedup.deduplicate, shingle_dedup.deduplicate):
        kept = op(docs([(1, a), (2, b), (2, a), (2, b), (None, a)])).collect()
        assert sorted((str(r["doc_id"]), r["text"]) for r in kept) == sorted([("1", a), ("2", b), ("None", a)])


def test_components_of_a_long_path(spark):
    path = [(i, i + 1) for i in range(200)] + [(1000, 1001), (1001, 1000), (7, 7)]
    got = {(r["node"], r["root"]) for r in graph.components(spark.createDataFrame(path, "a long, b long")).collect()}
    assert got == {(i, 0) for i in range(1, 201)} | {(1001, 1000)}
    assert graph.components(spark.createDataFrame([], "a long, b long")).count() == 0


def brute_lines(rows):
    """Lines that go, by (id, line number)."""
    first, order, gone, worded = {}, [], set(), defaultdict(int)
    for i, t in sorted(rows, key=lambda r: (-1 if r[0] is None else r[0])):
        for k, line in enumerate((t or "").split("\n")):
            s = frozenset(line.encode().lower().split())
            if not s:
                continue
            if s in first:
                if first[s] != (i, k):
                    gone.add((i, k))
                continue
            if any(9 * len(s & o) >= 4 * (len(s) + len(o)) for o in order):
                gone.add((i, k))
            first[s] = (i, k)
            order.append(s)
    return gone


@pytest.mark.parametrize("group,frequent,few", [(512, 256, 4), (512, 256, 1), (6, 4, 1), (2, 1, 2)])
def test_line_dedup(docs, odd, monkeypatch, group, frequent, few):
    monkeypatch.setattr(line_dedup, "FEW", few)
    monkeypatch.setattr(line_dedup, "GROUP", group)
    monkeypatch.setattr(line_dedup, "FREQUENT", frequent)
    g = random.Random(5)
    words = [f"v{i}" for i in range(60)]
    bases = [[g.choice(words) for _ in range(g.randint(1, 25))] for _ in range(25)]

    def line():
        b = list(g.choice(bases))
        for _ in range(g.randrange(4)):
            b[g.randrange(len(b))] = g.choice(words)
        g.shuffle(b)
        return " ".join(b).upper() if g.random() < 0.2 else " ".join(b)

    rows = [(i, "\n".join(line() for _ in range(g.randint(1, 6)))) for i in range(100, 220)] + odd
    got = line_dedup.line_dedup(docs(rows, extra=True)).collect()
    assert {(r["doc_id"], k) for r in got for k in r["removed"]} == brute_lines(rows)
    assert all(r["n_removed"] >= len(r["removed"]) for r in got)
    assert line_dedup.line_dedup(docs(odd).limit(0)).count() == 0


def test_lines_are_removed_from_texts(docs):
    rows = [(1, "one two three four five\nkeep me here now"), (2, "six\n\nONE two three four five\nseven"), (3, None)]
    out = {r["doc_id"]: r["text"] for r in line_dedup.remove_lines(docs(rows)).collect()}
    assert out == {1: rows[0][1], 2: "six\n\nseven", 3: None}


def test_token_hashes_do_not_depend_on_place():
    h1, _, _, _ = line_dedup.tokenise([b"Alpha beta", b"gamma"])
    h2, _, _, _ = line_dedup.tokenise([b"xx\ngamma ALPHA", b"", b"beta"])
    assert set(h1.tolist()) <= set(h2.tolist()) and len(set(h2.tolist())) == 4


def shingle_set(t, width=5):
    w = (t or "").encode().lower().split()
    return frozenset(tuple(w[i : i + width]) for i in range(max(1, len(w) - width + 1))) if w else frozenset()


def test_near_copies_of_whole_texts(docs, odd):
    g = random.Random(6)
    words = [f"w{i}" for i in range(300)]
    passage = " ".join(g.choice(words) for _ in range(40))
    rows = list(enumerate(near_texts(g, 120), 10)) + odd + [(900, "WORD"), (901, "a b"), (902, "A\tB")]
    rows += [(1000 + i, " ".join(g.choice(words) for _ in range(30)) + " " + passage) for i in range(20)]  # shared, not similar
    chain = [g.choice(words) for _ in range(100)]
    for i in range(15):  # neighbours are similar, the ends are not
        rows.append((1100 + i, " ".join(chain)))
        chain = chain[4:] + [g.choice(words) for _ in range(4)]
    sets = {i: shingle_set(t) for i, t in rows if i is not None}
    ids = sorted(sets)
    near = lambda a, b: a == b or (bool(a & b) and 9 * len(a & b) >= 4 * (len(a) + len(b)))
    comp = components([(a, b) for a in ids for b in ids if a < b and near(sets[a], sets[b])], ids)
    kept = [r["doc_id"] for r in shingle_dedup.deduplicate(docs(rows)).collect()]
    assert sorted(i for i in kept if i is not None) == sorted(set(comp.values())) and kept.count(None) == 2
    assert len(set(comp.values())) < len([r for r in simhash_dedup.deduplicate(docs(rows)).collect() if r["doc_id"] is not None])
    assert shingle_dedup.similar(docs([]).limit(0)).count() == 0


def test_pipeline_stage_drops_copies_with_edits(spark, docs):
    import corpus_pipeline

    a = [f"u{i}" for i in range(200)]
    b = [f"x{i}" if i in (20, 60, 100, 140) else w for i, w in enumerate(a)]
    assert (brute_fp(" ".join(a)) ^ brute_fp(" ".join(b))).bit_count() > simhash_dedup.DISTANCE
    kept = corpus_pipeline.near_dedup(spark, docs([(1, " ".join(a)), (2, " ".join(b)), (3, "other words")]), "")
    assert sorted(r["doc_id"] for r in kept.collect()) == [1, 3]


def test_near_copies_are_settled_before_all_pairs_are_made(spark, docs, monkeypatch):
    """A group of near copies whose first document is far from most: rounds linear in the rows join it, results stay."""
    none = dict.fromkeys(shingle_dedup._SKETCH, 0)
    crowd = spark.createDataFrame([{"key": 1, "a": i, "meta": 100 << 32, "root": i, **none} for i in range(40)], "key long, a long, meta long, root long, s0 long, s1 long, s2 long, s3 long")
    assert shingle_dedup._crowd(crowd) == (40, 780)
    rounds = [{tuple(r) for r in shingle_dedup._asked(crowd, salt).collect()} for salt in (0, 1)]
    assert all(len(r) == 39 and all(a > b for a, b in r) for r in rounds) and rounds[0] != rounds[1]

    rng = np.random.default_rng(5)
    base = [f"w{i}" for i in range(120)]
    texts = []
    for i in range(40):
        words = list(base)
        for at in rng.choice(24, 1 if i else 4, replace=False) * 5:
            words[at] = f"x{i}y{at}"
        texts.append(" ".join(words))
    made, all_pairs = [], shingle_dedup._apart

    def counting(rest):
        made.append(all_pairs(rest).count())
        return all_pairs(rest)

    monkeypatch.setattr(shingle_dedup, "_apart", counting)
    got = []
    for crowded in (float("inf"), 0):
        monkeypatch.setattr(shingle_dedup, "CROWDED", crowded)
        got.append(sorted(map(tuple, shingle_dedup.similar(docs(list(enumerate(texts)))).collect())))
    assert got[0] == got[1] and made[1] <= made[0]


@pytest.mark.parametrize("batch", [1, 3, 10_000])
def test_small_keys_give_pairs_and_large_ones_their_members(spark, batch):
    """Keys cut by batches at any place, repeated rows and keys of one class alone included."""
    rng = np.random.default_rng(11)
    size = {(k, a): int(rng.integers(80, 130)) for k in range(25) for a in rng.choice(60, rng.integers(1, 9 if k % 3 else 40), replace=False).tolist()}
    rows = [(k, a, n << 32 | int(rng.integers(0, 15))) for (k, a), n in size.items()]
    keys = spark.createDataFrame(rows + rows[::4], "key long, a long, meta long").coalesce(2)

    def may_match(x, y):
        (n1, p1), (n2, p2) = divmod(x, 1 << 32), divmod(y, 1 << 32)
        return 5 * n1 >= 4 * n2 and 5 * n2 >= 4 * n1 and 9 * min(n1 - p1, n2 - p2) >= 4 * (n1 + n2)

    pairs, members = set(), set()
    for k in range(25):
        own = sorted((a, m) for key, a, m in rows if key == k)
        large = len(own) > shingle_dedup.SMALL
        members |= {(k, *x) for x in own if large}
        pairs |= {(y[0], x[0]) for i, x in enumerate(own[: 1 if large else None]) for y in own[i + 1 :] if may_match(x[1], y[1])}
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(name)
    spark.conf.set(name, str(batch))
    try:
        got = shingle_dedup._met(keys).collect()
    finally:
        spark.conf.set(name, before)
    assert {(r["a"], r["b"]) for r in got if r["key"] is None} == pairs
    assert sorted((r["key"], r["a"], r["meta"]) for r in got if r["key"] is not None) == sorted(members)


def test_sets_meet_at_the_smaller_class_in_slots(spark, docs, monkeypatch):
    """Verification against brute force where one class has more pairs than a slot, with and without lists that are broadcast."""
    from tsubset.llm.common import Scratch

    monkeypatch.setattr(shingle_dedup, "SLOT", 3)
    base = [f"w{i}" for i in range(150)]
    texts = [" ".join(base[: 150 - 4 * i]) for i in range(14)] + [None, ""]
    rows = shingle_dedup._rows(docs([*enumerate(texts), (3, texts[3]), (None, texts[5])]), "doc_id", "text")
    parts = shingle_dedup._classes_and_counts(rows).where("chunk IS NULL")
    classes = parts.groupBy("a").agg(F.min("doc_id").alias("least"), F.first("n").alias("n"), F.first("bins").alias("bins")).localCheckpoint()
    of = {r["a"]: shingle_set(texts[r["least"]]) for r in classes.collect()}
    pairs = [(a, b) for a in of for b in of if a > b]
    want = {(a, b) for a, b in pairs if 5 * len(of[a] & of[b]) >= 4 * len(of[a] | of[b])}
    for few in (0, 1000):
        monkeypatch.setattr(shingle_dedup, "BROADCAST_IDS", few)
        found = shingle_dedup._verified(spark.createDataFrame(pairs, "a long, b long"), rows, classes, Scratch(spark))
        assert sorted(map(tuple, found.collect())) == sorted(want) and 14 < len(want) < len(pairs)
    close = {tuple(r) for r in shingle_dedup._close(spark.createDataFrame(pairs, "a long, b long"), classes).collect()}
    assert want <= close and len(close) < len(pairs)


def test_components_on_the_driver_and_in_tables(spark, monkeypatch):
    rng = np.random.default_rng(2)
    edges = [(int(a), int(b)) for a, b in rng.integers(-40, 40, (50, 2))]
    got = []
    for most in (0, 1000):
        monkeypatch.setattr(graph, "LOCAL_EDGES", most)
        got.append(sorted(map(tuple, graph.components(spark.createDataFrame(edges, "a long, b long")).collect())))
        assert graph.components(spark.createDataFrame([], "a long, b long")).count() == 0
    assert got[0] == got[1] and got[0]


def test_near_dedup_leaves_no_tables_of_its_steps(spark, docs):
    """Only tables that the result still reads stay on disk: rows and names of their components."""
    from pathlib import Path

    top = Path(spark.sparkContext.getCheckpointDir().removeprefix("file:")).parent
    tables = lambda: {p for p in top.rglob("tables-*/*") if p.is_dir()}
    before = tables()
    shingle_dedup.similar(docs([(i, " ".join(f"w{j}" for j in range(i % 7, 60))) for i in range(30)])).count()
    assert 0 < len(tables() - before) <= 2


def test_wide_sketches_cut_pairs_before_words_are_read(spark):
    """No pair that matches is lost, and most of those that share just too little go."""
    from tsubset.llm.common import Scratch

    base = [f"w{i}" for i in range(72)]
    near = [" ".join(base[:-k] + [f"x{k}y{i}" for i in range(k)]) for k in range(1, 31)]
    lines = line_dedup._lines_and_counts(spark.createDataFrame([(0, "\n".join([" ".join(base), *near]))], "d long, t string")).where("doc IS NOT NULL")
    classes = lines.groupBy("a", "b").agg(F.min(F.struct("doc", "line", "n", "u", "v")).alias("first"))
    of = {r["line"]: r["a"] for r in lines.collect()}
    pairs = spark.createDataFrame([(of[0], of[k]) for k in range(1, 31)], "a long, c long")
    left = {r["ln"] for r in line_dedup._class_pairs(pairs, classes, None, Scratch(spark)).collect()}
    assert set(range(1, 9)) <= left and len(left) < 16  # 64 shared words of 72 are enough


def test_line_dedup_leaves_no_tables_of_its_steps(spark, docs):
    from pathlib import Path

    top = Path(spark.sparkContext.getCheckpointDir().removeprefix("file:")).parent
    tables = lambda: {p for p in top.rglob("tables-*/*") if p.is_dir()}
    before = tables()
    line_dedup.line_dedup(docs([(i, " ".join(f"w{j}" for j in range(i % 7, 20))) for i in range(30)])).count()
    assert len(tables() - before) == 1
