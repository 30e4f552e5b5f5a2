"""Exact ranks of small graphs by a dense solve."""

import numpy as np


def solve(edges, ids, alpha=0.85, dangling="drop"):
    at = {v: i for i, v in enumerate(ids)}
    n = len(ids)
    m = np.zeros((n, n))
    out = {v: sum(1 for a, _ in edges if a == v) for v in ids}
    for a, b in edges:
        m[at[b], at[a]] += 1 / out[a]
    if dangling == "spread":
        for v in ids:
            if not out[v]:
                m[:, at[v]] = 1 / n
    x = np.linalg.solve(np.eye(n) - alpha * m, np.full(n, (1 - alpha) / n))
    return dict(zip(ids, x, strict=True))


def both(edges):
    return sorted({*edges, *((b, a) for a, b in edges)})
