"""Brute-force answers over small point lists."""

from __future__ import annotations


def greedy(a, b):
    """``a``, ``b``: (id, x, y, cap) tuples. Sorted (a_id, b_id, d2, units)."""
    left_a, left_b = {p[0]: p[3] for p in a}, {p[0]: p[3] for p in b}
    edges = sorted(((p[1] - q[1]) ** 2 + (p[2] - q[2]) ** 2, p[0], q[0]) for p in a for q in b)
    out = []
    for d, i, j in edges:
        units = min(left_a[i], left_b[j])
        if units > 0:
            left_a[i] -= units
            left_b[j] -= units
            out.append((i, j, d, units))
    return sorted(out)


def rows(df, *cols):
    return sorted(tuple(r[c] for c in cols) for r in df.collect())
