"""Small gradient-boosted decision trees over quantile bins, in numpy, for models fitted on bounded samples."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np


@dataclass
class Tree:
    """Arrays of nodes: a node with feature -1 is a leaf. Rows go left where x <= cut."""

    feature: list[int] = field(default_factory=list)
    cut: list[float] = field(default_factory=list)
    left: list[int] = field(default_factory=list)
    right: list[int] = field(default_factory=list)
    value: list[float] = field(default_factory=list)

    def add(self) -> int:
        for column, x in ((self.feature, -1), (self.cut, 0.0), (self.left, -1), (self.right, -1), (self.value, 0.0)):
            column.append(x)
        return len(self.feature) - 1

    def frozen(self) -> tuple[np.ndarray, ...]:
        return tuple(np.asarray(x) for x in (self.feature, self.cut, self.left, self.right, self.value))

    def paths(self) -> list[list[tuple[int, bool, float]]]:
        """The conjunction (feature, goes left, cut) that leads to each node but the root."""
        found: list[list[tuple[int, bool, float]]] = []
        stack: list[tuple[int, list]] = [(0, [])]
        while stack:
            at, way = stack.pop()
            if way:
                found.append(way)
            if self.feature[at] >= 0:
                stack.append((self.right[at], [*way, (self.feature[at], False, self.cut[at])]))
                stack.append((self.left[at], [*way, (self.feature[at], True, self.cut[at])]))
        return found


def apply(tree: tuple[np.ndarray, ...], x: np.ndarray) -> np.ndarray:
    feature, cut, left, right, value = tree
    at = np.zeros(len(x), dtype=np.int64)
    rows = np.arange(len(x))
    while True:
        f = feature[at]
        inner = f >= 0
        if not inner.any():
            return value[at]
        goes = x[rows, np.where(inner, f, 0)] <= cut[at]
        at = np.where(inner, np.where(goes, left[at], right[at]), at)


@dataclass
class Boosted:
    base: float
    trees: list[tuple[np.ndarray, ...]]
    shapes: list[Tree]

    def margin(self, x: np.ndarray) -> np.ndarray:
        out = np.full(len(x), self.base)
        for t in self.trees:
            out += apply(t, x)
        return out

    def probability(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.margin(x), -30, 30)))


def fit(x: np.ndarray, y: np.ndarray, *, rounds: int = 40, depth: int = 3, rate: float = 0.2, bins: int = 32, least: float = 5.0, ridge: float = 1.0, columns: float = 1.0, seed: int = 7) -> Boosted:
    """Logistic boosting. least: the smallest sum of second derivatives in a child; columns: share of columns a tree may use."""
    x, y = np.asarray(x, dtype=np.float64), np.asarray(y, dtype=np.float64)
    n, d = x.shape
    mean = min(max(float(y.mean()) if n else 0.5, 1e-3), 1 - 1e-3)
    base = float(np.log(mean / (1 - mean)))
    if not n or y.min() == y.max():
        return Boosted(base, [], [])
    edges = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, bins + 1)[1:-1], method="lower")) for j in range(d)]
    coded = np.stack([np.searchsorted(edges[j], x[:, j], side="left") for j in range(d)], axis=1).astype(np.int64)
    width = bins + 1
    rng, margin = np.random.default_rng(seed), np.full(n, base)
    trees, shapes = [], []
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-margin))
        g, h = y - p, np.maximum(p * (1 - p), 1e-6)
        allowed = np.sort(rng.choice(d, max(1, int(round(d * columns))), replace=False))
        tree, step = Tree(), np.zeros(n)
        todo = [(tree.add(), np.arange(n), 0)]
        while todo:
            at, rows, level = todo.pop()
            gs, hs = g[rows].sum(), h[rows].sum()
            tree.value[at] = float(rate * gs / (hs + ridge))
            best = (1e-6, -1, -1)
            if level < depth:
                for j in allowed:
                    if not len(edges[j]):
                        continue
                    gl = np.cumsum(np.bincount(coded[rows, j], weights=g[rows], minlength=width))[: len(edges[j])]
                    hl = np.cumsum(np.bincount(coded[rows, j], weights=h[rows], minlength=width))[: len(edges[j])]
                    gain = gl**2 / (hl + ridge) + (gs - gl) ** 2 / (hs - hl + ridge) - gs**2 / (hs + ridge)
                    gain[(hl < least) | (hs - hl < least)] = -1
                    k = int(gain.argmax())
                    if gain[k] > best[0]:
                        best = (float(gain[k]), int(j), k)
            if best[1] < 0:
                step[rows] = tree.value[at]
                continue
            _, j, k = best
            goes = coded[rows, j] <= k
            tree.feature[at], tree.cut[at] = j, float(edges[j][k])
            tree.left[at], tree.right[at] = tree.add(), tree.add()
            todo += [(tree.left[at], rows[goes], level + 1), (tree.right[at], rows[~goes], level + 1)]
        margin += step
        trees.append(tree.frozen())
        shapes.append(tree)
    return Boosted(base, trees, shapes)
