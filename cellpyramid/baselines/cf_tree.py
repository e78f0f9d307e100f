"""Clustering features (count, sum, sum of squares) in a height-balanced tree for each partition, merged by a tree of exchanges."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

SCHEMA = "n long, sx double, sy double, sq double"


class Node:
    """Up to ``branching`` features (rows n, sx, sy, sq); an inner node has a child for each."""

    __slots__ = ("rows", "count", "children")

    def __init__(self, branching: int, leaf: bool):
        self.rows, self.count = np.zeros((branching + 1, 4)), 0
        self.children: list[Node] | None = None if leaf else []

    def nearest(self, f: np.ndarray) -> int:
        own = self.rows[: self.count]
        gap = own[:, 1:3] / own[:, :1] - f[1:3] / f[0]
        return int((gap * gap).sum(axis=1).argmin())

    def append(self, f: np.ndarray, child: Node | None = None) -> None:
        self.rows[self.count] = f
        self.count += 1
        if self.children is not None:
            self.children.append(child)


class Tree:
    """Leaf features whose radius stays below a threshold. A feature descends to the nearest child on every level; a node
    that overflows splits between its two farthest features. With more than ``most`` leaf features the threshold doubles
    and the tree is built anew from them."""

    def __init__(self, threshold: float, most: int, branching: int = 16):
        self.threshold, self.most, self.branching = threshold, most, branching
        self.root, self.leaves = Node(branching, True), 0

    def add(self, f: np.ndarray) -> None:
        if split := self._insert(self.root, f):
            top = Node(self.branching, False)
            for node in split:
                top.append(node.rows[: node.count].sum(axis=0), node)
            self.root = top
        if self.leaves > self.most:
            old, self.threshold, self.root, self.leaves = self.features(), self.threshold * 2, Node(self.branching, True), 0
            for row in old:
                self.add(row)

    def _insert(self, node: Node, f: np.ndarray) -> tuple[Node, Node] | None:
        if node.children is None:
            if node.count:
                i = node.nearest(f)
                both = node.rows[i] + f
                if both[3] / both[0] - ((both[1:3] / both[0]) ** 2).sum() <= self.threshold**2:
                    node.rows[i] = both
                    return None
            node.append(f)
            self.leaves += 1
        else:
            i = node.nearest(f)
            node.rows[i] += f
            if split := self._insert(node.children[i], f):
                a, b = split
                node.rows[i], node.children[i] = a.rows[: a.count].sum(axis=0), a
                node.append(b.rows[: b.count].sum(axis=0), b)
        return self._split(node) if node.count > self.branching else None

    def _split(self, node: Node) -> tuple[Node, Node]:
        own = node.rows[: node.count]
        c = own[:, 1:3] / own[:, :1]
        d = ((c[:, None] - c[None]) ** 2).sum(axis=2)
        i, j = np.unravel_index(int(d.argmax()), d.shape)
        parts = Node(self.branching, node.children is None), Node(self.branching, node.children is None)
        for k in range(node.count):
            side = parts[int(d[k, j] < d[k, i]) if k not in (i, j) or i == j else int(k == j)]
            if side.count >= self.branching:  # all features in one place
                side = parts[0] if side is parts[1] else parts[1]
            side.append(own[k], node.children[k] if node.children is not None else None)
        return parts

    def features(self) -> np.ndarray:
        """All leaf features."""
        out, todo = [], [self.root]
        while todo:
            node = todo.pop()
            if node.children is None:
                out.append(node.rows[: node.count])
            else:
                todo.extend(node.children)
        return np.concatenate(out) if out else np.zeros((0, 4))

    def height(self) -> int:
        node, h = self.root, 1
        while node.children:
            node, h = node.children[0], h + 1
        return h


def _frame(rows: np.ndarray) -> pd.DataFrame:
    return pd.DataFrame({"n": rows[:, 0].astype("int64"), "sx": rows[:, 1], "sy": rows[:, 2], "sq": rows[:, 3]})


def leaves(points: DataFrame, threshold: float = 0.5, most: int = 500, branching: int = 16) -> DataFrame:
    """``(n, sx, sy, sq)``: at most ``most`` leaves of each partition. Features add up, so totals do not depend on the cut."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        tree = Tree(threshold, most, branching)
        for batch in batches:
            x, y = batch["x"].to_numpy(float), batch["y"].to_numpy(float)
            for row in np.column_stack([np.ones(len(x)), x, y, x * x + y * y]):
                tree.add(row)
        yield _frame(tree.features())

    return points.select("x", "y").mapInPandas(run, SCHEMA)


def merged(points: DataFrame, threshold: float = 0.5, most: int = 500, branching: int = 16, width: int = 8) -> DataFrame:
    """At most ``most`` leaves of all points: the partitions' leaves meet ``width`` to one in rounds of exchanges."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        tree = Tree(threshold, most, branching)
        for batch in batches:
            for row in batch.to_numpy(float):
                tree.add(row)
        yield _frame(tree.features())

    rows, parts = leaves(points, threshold, most, branching), points.rdd.getNumPartitions()
    while parts > 1:
        parts = -(-parts // width)
        rows = rows.repartition(parts).mapInPandas(run, SCHEMA)
    return rows


def run(points: DataFrame, k: int, threshold: float = 0.5, most: int = 500, rounds: int = 30, seed: int = 1) -> list[tuple[float, float]]:
    """Centres: the merged leaves, at most ``most`` (or 4k) rows, are clustered on the driver by weighted k-means with
    spread-out seeds."""
    own = np.array([tuple(r) for r in merged(points, threshold, max(most, 4 * k)).collect()], float).reshape(-1, 4)
    if not len(own):
        return []
    own = own[np.lexsort(own.T)]
    w, c = own[:, 0], own[:, 1:3] / own[:, :1]
    rng = np.random.default_rng(seed)
    centres = [c[int(w.argmax())]]
    while len(centres) < min(k, len(c)):
        d = np.min([((c - x) ** 2).sum(axis=1) for x in centres], axis=0) * w
        centres.append(c[int(rng.choice(len(c), p=d / d.sum()))] if d.sum() > 0 else c[len(centres)])
    m = np.array(centres)
    for _ in range(rounds):
        near = ((c[:, None] - m[None]) ** 2).sum(axis=2).argmin(axis=1)
        new = np.array([np.average(c[near == i], axis=0, weights=w[near == i]) if (near == i).any() else m[i] for i in range(len(m))])
        if np.allclose(new, m):
            break
        m = new
    return [tuple(map(float, x)) for x in m]


def totals(points: DataFrame, threshold: float = 0.5, most: int = 500) -> DataFrame:
    """Sum of all leaves' features."""
    return merged(points, threshold, most).agg(F.sum("n").alias("n"), F.sum("sx").alias("sx"), F.sum("sy").alias("sy"), F.sum("sq").alias("sq"))
