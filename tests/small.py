"""Plain reference versions on small graphs."""

from __future__ import annotations

from fractions import Fraction
from itertools import combinations

import numpy as np


def cliques(edges, k):
    near = {}
    for a, b in edges:
        near.setdefault(a, set()).add(b)
        near.setdefault(b, set()).add(a)
    return [c for c in combinations(sorted(near), k) if all(y in near[x] for x, y in combinations(c, 2))]


def positions(found):
    ids = sorted({v for c in found for v in c})
    at = {v: i for i, v in enumerate(ids)}
    return ids, np.array([[at[v] for v in c] for c in found])


def densest(found):
    """(density, union of all optimal sets) over every subset of the vertices in cliques."""
    ids = sorted({v for c in found for v in c})
    best, union = Fraction(0), set()
    for r in range(1, len(ids) + 1):
        for s in combinations(ids, r):
            inside = set(s)
            d = Fraction(sum(inside.issuperset(c) for c in found), r)
            if d > best:
                best, union = d, set(s)
            elif d == best:
                union |= inside
    return best, union


def core_values(found):
    live, kappa, level = list(found), {}, 0
    left = {v for c in found for v in c}
    while left:
        deg = {v: sum(v in c for c in live) for v in left}
        level = max(level, min(deg.values()))
        gone = {v for v in left if deg[v] <= level}
        kappa |= dict.fromkeys(gone, level)
        left -= gone
        live = [c for c in live if not gone & set(c)]
    return kappa
