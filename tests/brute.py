"""Brute force over instants: random relations and what must be valid at each time."""

import random
from collections import Counter

OPEN = 10**6
SCHEMA = "k long, x long, vs long, ve long"


def bags(seed, cases=40, keys=2, most=6, domain=16, nulls=0.1, opens=0.15, width=None):
    """Random rows (k, x, vs, ve) on both sides; k holds the case."""
    g = random.Random(seed)

    def side(case):
        rows = []
        for _ in range(g.randint(0, most)):
            s = g.randrange(domain - 1)
            e = None if g.random() < opens else g.randrange(s + 1, min(domain, s + (width or domain)) + 1)
            k = None if g.random() < nulls else case * 10 + g.randrange(keys)
            rows.append((k, g.randrange(2), s, e))
        return rows

    left, right = [], []
    for c in range(cases):
        left += side(c)
        right += side(c)
    return left, right


def at(rows, t):
    """Rows without their period that are valid at t."""
    return Counter(r[:-2] for r in rows if r[-2] <= t and (r[-1] is None or t < r[-1]))


def instants(*sides):
    ends = {x for rows in sides for r in rows for x in r[-2:] if x is not None}
    return sorted(ends | {x - 1 for x in ends} | {x + 1 for x in ends} | {OPEN})


def collected(df):
    """Rows as tuples, the period last."""
    return [tuple(r) for r in df.collect()]


def same(got, expected_at, times):
    """``got`` rows against a function from an instant to the multiset that must be valid there."""
    for t in times:
        a, b = at(got, t), +Counter(expected_at(t))
        assert a == b, f"at {t}: surplus {a - b}, missing {b - a}"
