"""The relations of the engine and the in-memory form of a tree inside a kernel."""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property

import numpy as np
from pyspark.sql import DataFrame

NODES = "tree_id bigint, node int, parent int, ord int, depth int, label string, size int, rl int, is_keyroot boolean, owner int"
TREES = (
    "tree_id bigint, n int, labels array<string>, label_keys array<bigint>, sizes array<int>, keyroots array<int>, kr_height array<int>, max_depth int,"
    " height int, sum_sub bigint, sum_sub_left bigint, fingerprint bigint"
)
PAIRS = "pair_id bigint, left_id bigint, right_id bigint"
DISTANCES = "pair_id bigint, left_id bigint, right_id bigint, distance double, cells bigint, levels int, strategy string"
EDIT_OPS = "pair_id bigint, step int, op string, left_node int, right_node int, cost double"


def require(df: DataFrame, *columns: str) -> DataFrame:
    """``df``, if it has the columns; a clear error otherwise."""
    missing = [c for c in columns if c not in df.columns]
    if missing:
        raise ValueError(f"missing columns {missing}; there are {df.columns}")
    return df


@dataclass(eq=False)
class Tree:
    """A rooted ordered tree as preorder arrays.  Everything structural follows from the subtree sizes."""

    sizes: np.ndarray
    labels: np.ndarray  # int64 keys

    @property
    def n(self) -> int:
        return len(self.sizes)

    @cached_property
    def reach(self) -> np.ndarray:
        """Last preorder node of each subtree."""
        return np.arange(self.n) + self.sizes - 1

    @cached_property
    def owner(self) -> np.ndarray:
        """The keyroot on whose spine a node lies: the first node with the same reach."""
        first = np.full(self.n, self.n, dtype=np.int64)
        np.minimum.at(first, self.reach, np.arange(self.n))
        return first[self.reach]

    @cached_property
    def keyroots(self) -> np.ndarray:
        return np.flatnonzero(self.owner == np.arange(self.n))

    @cached_property
    def heights(self) -> np.ndarray:
        """Height of each keyroot in the tree of keyroots: a keyroot is as high as the highest keyroot strictly inside, plus one.

        One pass from the last keyroot to the first; the nearest enclosing keyroot takes the height on.
        """
        kr, reach = self.keyroots.tolist(), self.reach.tolist()
        height, parent, stack = [0] * len(kr), [-1] * len(kr), []
        for i, k in enumerate(kr):
            while stack and reach[kr[stack[-1]]] < k:
                stack.pop()
            parent[i] = stack[-1] if stack else -1
            stack.append(i)
        for i in range(len(kr) - 1, 0, -1):
            height[parent[i]] = max(height[parent[i]], height[i] + 1)
        return np.array(height, dtype=np.int64)

    @cached_property
    def keyroot_parents(self) -> np.ndarray:
        """The nearest enclosing keyroot of each keyroot (-1: none)."""
        out, stack = [], []
        for k in self.keyroots.tolist():
            while stack and self.reach[stack[-1]] < k:
                stack.pop()
            out.append(stack[-1] if stack else -1)
            stack.append(k)
        return np.array(out, dtype=np.int64)

    @cached_property
    def parents(self) -> np.ndarray:
        out, stack = np.full(self.n, -1, dtype=np.int64), []
        reach = self.reach
        for i in range(self.n):
            while stack and reach[stack[-1]] < i:
                stack.pop()
            out[i] = stack[-1] if stack else -1
            stack.append(i)
        return out

    @cached_property
    def depths(self) -> np.ndarray:
        out = np.zeros(self.n, dtype=np.int64)
        for i, p in enumerate(self.parents.tolist()):
            out[i] = out[p] + 1 if p >= 0 else 0
        return out

    @cached_property
    def work(self) -> int:
        """Sum of the keyroots' subtree sizes: cells of a pair are the product of its two trees' sums."""
        return int(self.sizes[self.keyroots].sum())

    @cached_property
    def mirror_order(self) -> np.ndarray:
        """Preorder of the tree with all sibling orders reversed, as node numbers of this tree."""
        kids: list[list[int]] = [[] for _ in range(self.n)]
        for i, p in enumerate(self.parents.tolist()):
            if p >= 0:
                kids[p].append(i)
        out, stack = [], [0] if self.n else []
        while stack:
            i = stack.pop()
            out.append(i)
            stack.extend(kids[i])
        return np.array(out, dtype=np.int64)

    def mirrored(self) -> "Tree":
        order = self.mirror_order
        return Tree(self.sizes[order], self.labels[order])


def from_depths(depths: list[int] | np.ndarray, labels: np.ndarray | None = None) -> Tree:
    """A tree from the depth of each node in preorder."""
    n = len(depths)
    sizes, stack = np.ones(n, dtype=np.int64), []
    for i in range(n):
        while stack and depths[stack[-1]] >= depths[i]:
            j = stack.pop()
            sizes[j] = i - j
        stack.append(i)
    for j in stack:
        sizes[j] = n - j
    return Tree(sizes, np.zeros(n, dtype=np.int64) if labels is None else labels)
