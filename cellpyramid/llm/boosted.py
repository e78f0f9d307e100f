"""Gradient-boosted trees for small tables: trained on the driver, scored as a SQL expression."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

@dataclass(frozen=True)
class Node:
    feature: int = -1
    cut: float = 0.0
    low: "Node | None" = None  #: feature <= cut
    high: "Node | None" = None
    value: float = 0.0


@dataclass(frozen=True)
class Model:
    start: float
    trees: tuple[Node, ...]

    def raw(self, x: np.ndarray) -> np.ndarray:
        def walk(node: Node, rows: np.ndarray) -> np.ndarray:
            if node.low is None:
                return np.full(len(rows), node.value)
            left = rows[:, node.feature] <= node.cut
            out = np.empty(len(rows))
            out[left], out[~left] = walk(node.low, rows[left]), walk(node.high, rows[~left])
            return out

        return self.start + sum((walk(t, x) for t in self.trees), np.zeros(len(x)))

    def score_text(self, features: list[str]) -> str:
        """Probability as a SQL expression of nested CASE over the expressions of the features."""

        def walk(node: Node) -> str:
            if node.low is None:
                return f"{node.value!r}D"
            return f"CASE WHEN {features[node.feature]} <= {node.cut!r}D THEN {walk(node.low)} ELSE {walk(node.high)} END"

        total = " + ".join([f"{self.start!r}D", *map(walk, self.trees)])
        return f"1D / (1D + exp(-({total})))"


def fit(x: np.ndarray, y: np.ndarray, trees: int = 24, depth: int = 3, rate: float = 0.3, least: int = 10) -> Model:
    """Logistic loss, Newton leaf values, exact splits over the distinct values of each feature."""
    start = float(np.log((y.mean() + 1e-6) / (1 - y.mean() + 1e-6)))
    raw, grown = np.full(len(y), start), []
    for _ in range(trees):
        p = 1 / (1 + np.exp(-raw))
        g, h = y - p, p * (1 - p) + 1e-9

        def grow(rows: np.ndarray, left: int) -> Node:
            total_g, total_h = g[rows].sum(), h[rows].sum()
            best, gain = None, 1e-6
            if left and len(rows) >= 2 * least:
                for f in range(x.shape[1]):
                    order = rows[np.argsort(x[rows, f], kind="stable")]
                    v, cg, ch = x[order, f], np.cumsum(g[order]), np.cumsum(h[order])
                    at = np.flatnonzero(v[1:] > v[:-1])
                    at = at[(at + 1 >= least) & (len(rows) - at - 1 >= least)]
                    if len(at):
                        gains = cg[at] ** 2 / (ch[at] + 1) + (total_g - cg[at]) ** 2 / (total_h - ch[at] + 1) - total_g**2 / (total_h + 1)
                        k = int(gains.argmax())
                        if gains[k] > gain:
                            best, gain = (f, float((v[at[k]] + v[at[k] + 1]) / 2)), gains[k]
            if best is None:
                return Node(value=float(rate * total_g / (total_h + 1)))
            f, cut = best
            side = x[rows, f] <= cut
            return Node(f, cut, grow(rows[side], left - 1), grow(rows[~side], left - 1))

        tree = grow(np.arange(len(y)), depth)
        grown.append(tree)
        raw = raw + Model(0.0, (tree,)).raw(x)
    return Model(start, tuple(grown))
