"""In-task numpy kernels over one partition's subgraphs. No Spark objects here."""

from __future__ import annotations

import numpy as np


def weak_components(a: np.ndarray, b: np.ndarray, n: int) -> np.ndarray:
    """Smallest node of the component of each of n nodes."""
    root = np.arange(n)
    while True:
        ra, rb = root[a], root[b]
        lo, hi = np.minimum(ra, rb), np.maximum(ra, rb)
        open_ = lo != hi
        if not open_.any():
            return root
        np.minimum.at(root, hi[open_], lo[open_])
        while not np.array_equal(nxt := root[root], root):
            root = nxt


def block_power(src: np.ndarray, dst: np.ndarray, block: np.ndarray, alpha: float, eps: float, iters: int | None, dangling: str, most: int = 1000) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Rank inside every block at once: values, sweeps done and last L1 move of each node's block.

    With `iters` every block takes that many sweeps, else each stops by itself
    once its own L1 move is at most eps, and stays as it is from then on.
    """
    n = len(block)
    size = np.bincount(block, minlength=n).astype(float)
    jump = 1.0 / size[block]
    deg = np.bincount(src, minlength=n)
    share = 1.0 / deg[src] if len(src) else np.zeros(0)
    lost = deg == 0
    value, sweeps, l1 = jump.copy(), np.zeros(n, dtype=np.int32), np.full(n, np.inf)
    live = np.ones(n, dtype=bool)
    for _ in range(iters if iters is not None else most):
        new = np.bincount(dst, weights=value[src] * share, minlength=n).astype(float)  # of no edges it counts in integers
        if dangling == "spread" and lost.any():
            new += np.bincount(block[lost], weights=value[lost], minlength=n)[block] * jump
        new = alpha * new + (1 - alpha) * jump
        move = np.bincount(block, weights=np.abs(new - value), minlength=n)[block]
        value = np.where(live, new, value)
        l1 = np.where(live, move, l1)
        sweeps += live
        if iters is None:
            live = live & (move > eps)
            if not live.any():
                break
    return value, sweeps, l1


def rank_partition(src: np.ndarray, dst: np.ndarray, alpha: float, eps: float, iters: int | None, dangling: str, unit: str) -> dict[str, np.ndarray]:
    """From a partition's local edges (and a row v, v for each vertex) to its blocks and local ranks."""
    ids, flat = np.unique(np.concatenate([src, dst]), return_inverse=True)
    a, b = flat[: len(src)], flat[len(src) :]
    block = weak_components(a, b, len(ids)) if unit == "component" else np.zeros(len(ids), dtype=np.int64)
    real = a != b
    value, sweeps, l1 = block_power(a[real], b[real], block, alpha, eps, iters, dangling)
    size = np.bincount(block, minlength=len(ids))[block]
    return {"id": ids, "block": ids[block], "size": size, "lp": value, "lp_iters": sweeps, "lp_l1": l1}
