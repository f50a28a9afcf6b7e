"""Brute force: forest recursion without keyroots, tables or levels."""

from __future__ import annotations

from functools import lru_cache

import numpy as np

from canopy.model import Tree, from_depths


def random_tree(rng: np.random.Generator, n: int, alphabet: int = 2) -> Tree:
    depths = [0]
    for _ in range(n - 1):
        depths.append(int(rng.integers(1, depths[-1] + 2)))
    return from_depths(depths, rng.integers(0, alphabet, n))


def forest_recursion(x: Tree, y: Tree, delete, insert, rename) -> float:
    def kids(i, t):
        out, c = [], i + 1
        while c < i + t.sizes[i]:
            out.append(c)
            c += int(t.sizes[c])
        return tuple(out)

    @lru_cache(None)
    def f(a, b):
        if not a and not b:
            return 0
        if not a:
            return f(a, kids(b[0], y) + b[1:]) + insert(b[0])
        if not b:
            return f(kids(a[0], x) + a[1:], b) + delete(a[0])
        i, j = a[0], b[0]
        return min(f(kids(i, x) + a[1:], b) + delete(i), f(a, kids(j, y) + b[1:]) + insert(j), f(kids(i, x), kids(j, y)) + f(a[1:], b[1:]) + rename(i, j))

    return f((0,), (0,))
