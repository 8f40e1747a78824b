"""Kernels as plain functions: random values, batch edges, and ablations that must go wrong."""

import random

import pyarrow as pa
import pytest

from tsubset.plans.kernels import AntiGroup, BagGroup, SemiGroup, merge

OPEN = 2**63 - 1


def sides(g, domain=20, most=6):
    make = lambda: [(s, g.randrange(s + 1, domain + 1)) for s in (g.randrange(domain) for _ in range(g.randint(0, most)))]
    return make(), make()


def count(rows, t):
    return sum(s <= t < e for s, e in rows)


def run_bag(left, right, overlaps=False, order="stop_desc", right_sorted=True, **kw):
    group = BagGroup(overlaps, **kw)
    for p in sorted(right) if right_sorted else right:
        group.right(*p)
    key = {"stop_desc": lambda p: (-p[1], -p[0]), "start": lambda p: p, "none": None}[order]
    return [x for p in (sorted(left, key=key) if key else left) for x in group.left(*p)]


def wrong(cases, overlaps=False, **kw):
    g, bad = random.Random(5), 0
    for _ in range(cases):
        l, r = sides(g)
        out = run_bag(l, r, overlaps, **kw)
        f = (lambda a, b: min(a, b)) if overlaps else (lambda a, b: max(a - b, 0))
        bad += any(count(out, t) != f(count(l, t), count(r, t)) for t in range(21))
    return bad


@pytest.mark.parametrize("overlaps", [False, True])
def test_bag_kernel(overlaps):
    assert wrong(4000, overlaps) == 0


def test_bag_kernel_bound_and_no_empty_pieces():
    g = random.Random(6)
    for _ in range(3000):
        l, r = sides(g)
        out = run_bag(l, r)
        assert len(out) <= len(l) + len(r)
        assert all(s < e for s, e in out)


@pytest.mark.parametrize("kw", [{"drop_used": False, "halt": False}, {"order": "start"}, {"order": "none"}, {"right_sorted": False}])
def test_ablations_fail(kw):
    assert wrong(2000, **kw) > 0


def test_traced_example():
    left, right = [(0, 36), (12, 42), (50, 56)], [(17, 29), (24, 52)]
    assert run_bag(left, right) == [(52, 56), (12, 17), (0, 24), (29, 36)]


def test_anti_kernel():
    g = random.Random(7)
    for ordered in (False, True):
        for _ in range(2000):
            l, r = sides(g)
            group = AntiGroup(sorted_left=ordered)
            for p in sorted(r):
                group.right(*p)
            for s, e in sorted(l) if ordered else l:
                out = list(group.left(s, e))
                assert all(count(out, t) == (s <= t < e and not count(r, t)) for t in range(21))


def test_three_right_rows_give_two_pieces_and_no_tail():
    group = AntiGroup()
    for p in [(2, 4), (4, 6), (8, 12)]:
        group.right(*p)
    assert list(group.left(0, 10)) == [(0, 2), (6, 8)]


def test_semi_kernel():
    group = SemiGroup()
    for p in [(0, 36), (36, 40), (50, 56), (56, OPEN)]:
        group.right(*p)
    assert list(group.left(0, 40)) == [(0, 36), (36, 40)]
    assert list(group.left(52, OPEN)) == [(52, 56), (56, OPEN)]


@pytest.mark.parametrize("size", [1, 2, 7, 1000])
def test_keys_across_batches(size):
    g = random.Random(8)
    rows, expected = [], []
    for k in range(30):
        l, r = sides(g)
        rows += [(f"k{k:02}", 0, s, e, None) for s, e in sorted(r)] + [(f"k{k:02}", 1, s, e, k) for s, e in sorted(l, key=lambda p: (-p[1], -p[0]))]
        expected += [(k, s, e) for s, e in run_bag(l, r)]
    names = ["t", "side", "s", "e", "x"]
    kinds = [pa.string(), pa.int32(), pa.int64(), pa.int64(), pa.int64()]
    batches = [pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows[i : i + size]), kinds)], names=names) for i in range(0, len(rows), size)]
    out = [tuple(r.values()) for b in merge(iter(batches), lambda: BagGroup(False), 1) for r in b.to_pylist()]
    assert out == expected


def test_right_order_stays_an_invariant():
    g = random.Random(9)
    for _ in range(500):
        l, r = sides(g)
        group = BagGroup(False)
        for p in sorted(r):
            group.right(*p)
        for p in sorted(l, key=lambda p: (-p[1], -p[0])):
            list(group.left(*p))
            assert [x[0] for x in group.live] == sorted(x[0] for x in group.live)
