"""Randomised medoid search: from a random set of k medoids, swap one at a time for a random point while that is cheaper."""

from __future__ import annotations

import math
import os
import random
from collections.abc import Iterator
from concurrent.futures import ThreadPoolExecutor

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def cost(points: DataFrame, sets: list[list[tuple[float, float]]]) -> DataFrame:
    """``(set_no, cost)``: total distance to the nearest medoid, for several sets in one pass over the points."""
    near = lambda s: F.least(*[F.sqrt((F.col("x") - a) * (F.col("x") - a) + (F.col("y") - b) * (F.col("y") - b)) for a, b in s]) if len(s) > 1 else F.sqrt(F.pow(F.col("x") - s[0][0], 2) + F.pow(F.col("y") - s[0][1], 2))
    totals = points.agg(*[F.sum(near(s)).alias(f"c{i}") for i, s in enumerate(sets)])
    return totals.select(F.explode(F.array(*[F.struct(F.lit(i).alias("set_no"), F.col(f"c{i}").alias("cost")) for i in range(len(sets))])).alias("e")).select("e.*")


class Bounded:
    """Points, and what bounds the cost of any medoids from below without reading them again: the cells of ever finer grids,
    each with its number of points, their mean place, and how far they lie from it in sum and at most.

    ``limit``: the cost that a swap must come below to be of interest.
    """

    ACROSS = (16, 32, 64, 128, 256, 512)

    def __init__(self, points: DataFrame):
        self.points, self.limit, self.levels, self.slack = points, math.inf, [], 0.0
        self.own, self.near = None, {}
        ends = points.where("x is not null and y is not null").agg(*[f(c).alias(f"{n}{c}") for c in "xy" for n, f in (("lo", F.min), ("hi", F.max))]).first()
        found = [ends[k] for k in ("lox", "loy", "hix", "hiy")]
        if any(v is None or not math.isfinite(v) for v in found):
            return
        low, side = found[:2], max(found[2] - found[0], found[3] - found[1], 1e-300)
        if not math.isfinite(side):
            return
        across = self.ACROSS[-1]
        at = lambda c, k: F.least(F.floor((F.col(c) - F.lit(low[k])) / F.lit(side) * across), F.lit(across - 1)).cast("int").alias(f"i{c}")
        cells = points.where("x is not null and y is not null").groupBy(at("x", 0), at("y", 1)).agg(
            F.count("*").alias("n"), *[f(c).alias(f"{n}{c}") for c in "xy" for n, f in (("m", F.avg), ("v", F.var_pop), ("lo", F.min), ("hi", F.max))]
        )
        t = cells.toArrow()
        v = {c: t.column(c).to_numpy() for c in t.column_names}
        self.slack = float(v["n"].sum()) * 1e-11 * max(map(abs, found))  # rounding of means and distances
        for a in self.ACROSS:
            key, place = np.unique(v["ix"] // (across // a) * a + v["iy"] // (across // a), return_inverse=True)
            total = lambda x: np.bincount(place, x, len(key))
            n, square, corner = total(v["n"]), 0.0, 0.0
            mean = {c: total(v["n"] * v[f"m{c}"]) / n for c in "xy"}
            for c in "xy":
                square = square + total(v["n"] * (v[f"v{c}"] + (v[f"m{c}"] - mean[c][place]) ** 2))
                lo, hi = np.full(len(key), np.inf), np.full(len(key), -np.inf)
                np.minimum.at(lo, place, v[f"lo{c}"])
                np.maximum.at(hi, place, v[f"hi{c}"])
                corner = corner + np.maximum(hi - mean[c], mean[c] - lo) ** 2
            self.levels.append((n, mean["x"], mean["y"], np.sqrt(n * square), np.sqrt(corner)))

    def open(self, own: list[tuple[float, float]], tries: list[tuple[int, float, float]]) -> list[int]:
        """Numbers of the swaps whose cost the cells do not show to be ``limit`` at least.

        The distances of a cell's points to one medoid add up to no less than their number times that of their mean (a
        distance is convex), and each lies within the point's own distance from the mean. So a cell all of whose points have
        one nearest medoid is taken by its mean, and any other by its mean less the sum of the points' distances from it.
        """
        left, need = np.arange(len(tries)), self.limit * (1 + 1e-9) + self.slack
        who, xs, ys = np.array([t[0] for t in tries]), np.array([t[1] for t in tries], float), np.array([t[2] for t in tries], float)
        if own != self.own:
            self.own, self.near = own, {}
        for level, (n, mx, my, spread, radius) in enumerate(self.levels):
            parts, rows = [], max(1, 100_000 // len(n))
            for i in set(who[left].tolist()):
                if (level, i) not in self.near:  # distances to the two nearest of the medoids that stay
                    far = [np.hypot(mx - p, my - q) for k, (p, q) in enumerate(own) if k != i]
                    self.near[level, i] = np.sort(np.stack([*far, *[np.full(len(n), np.inf)] * 2]), axis=0)[:2].copy()
                mine = left[who[left] == i]
                parts += [(self.near[level, i], mine[k : k + rows]) for k in range(0, len(mine), rows)]

            def unsettled(job: tuple) -> np.ndarray:
                (near, next_), part = job
                new = np.hypot(mx - xs[part, None], my - ys[part, None])
                first = np.minimum(new, near)
                lead = np.where(new <= near, near, np.minimum(new, next_)) - first
                least = np.maximum(n * first - np.where(lead > wide, 0.0, spread), 0.0).sum(axis=1)
                return part[~(least >= need)]

            wide = 2 * radius * (1 + 1e-9)
            with ThreadPoolExecutor(os.cpu_count()) as pool:  # numpy leaves the lock
                left = np.sort(np.concatenate([left[:0], *pool.map(unsettled, parts)]))
        return left.tolist()


def swap_costs(points: DataFrame | Bounded, own: list[tuple[float, float]], tries: list[tuple[int, float, float]]) -> list[float]:
    """Cost of ``own`` after each swap (medoid number, x, y), in one pass: a point whose nearest medoid leaves goes to the
    second nearest or to the newcomer, any other to its own or to the newcomer. One distance for each point and swap, by
    slices of an Arrow batch that stay in a core's cache. Points without a coordinate count nothing.

    Of bounded points, only swaps that may come below the limit are priced, slice after slice up to one that holds a cheaper
    one; the others' costs are given as infinite."""
    if isinstance(points, Bounded):
        out, at, step = [math.inf] * len(tries), 0, 256
        while at < len(tries) and not any(c < points.limit for c in out[max(0, at - step // 2) : at]):
            some = [at + k for k in points.open(own, tries[at : at + step])]
            for k, c in zip(some, _priced(points.points, own, [tries[k] for k in some]) if some else ()):
                out[k] = c
            at, step = at + step, 2 * step
        return out
    return _priced(points, own, tries)


def _priced(points: DataFrame, own: list[tuple[float, float]], tries: list[tuple[int, float, float]]) -> list[float]:
    """The same of all of them, from the points alone."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        totals, held = np.zeros(len(tries)), 4096
        for whole in batches:
            for b in (whole.slice(at, held) for at in range(0, whole.num_rows, held)):
                place = np.stack([b.column(c).to_numpy(zero_copy_only=False).astype(float) for c in ("x", "y")])
                x, y = place[:, ~np.isnan(place).any(axis=0)]
                far = np.stack([np.sqrt((x - p) ** 2 + (y - q) ** 2) for p, q in own])
                nearest, ordered = far.argmin(axis=0), np.sort(far, axis=0)
                second = ordered[1] if len(own) > 1 else np.full(len(x), np.inf)
                kept = [np.where(nearest == i, second, ordered[0]) for i in range(len(own))]
                for k, (i, p, q) in enumerate(tries):
                    dx, dy = x - p, y - q
                    dx *= dx
                    dy *= dy
                    dx += dy
                    np.sqrt(dx, out=dx)
                    np.minimum(dx, kept[i], out=dx)
                    totals[k] += dx.sum()
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(tries))), pa.array(totals)], names=["k", "cost"])

    sums = points.select("x", "y").mapInArrow(run, "k long, cost double").groupBy("k").agg(F.sum("cost").alias("cost"))
    found = {r["k"]: r["cost"] for r in sums.collect()}
    return [found[k] for k in range(len(tries))]


def published_failures(n: int, k: int) -> int:
    """How many neighbours a local optimum must withstand: 1.25 % of all, 250 at least."""
    return max(250, math.ceil(0.0125 * k * (n - k)))


def run(points: DataFrame, k: int, restarts: int = 2, failures: int | None = None, seed: int = 1, batch: int = 256, most: int = 4096, drawn: int = 8192) -> tuple[list[tuple[float, float]], float]:
    """Best medoids found and their cost. A local optimum is one that ``failures`` random neighbours do not beat (by default
    the published number).

    Neighbours are tried ``batch`` at a time in one job, twice as many (up to ``most``) after each batch without a cheaper
    one and half as many after one with it; the first cheaper one is taken, as one after the other would. Most of them are
    seen to be no cheaper from the cells of ``Bounded``; the points price the rest.
    Candidates come from all points, ``drawn`` at a time: those with the least hashes under a fresh seed.
    """
    rng = random.Random(seed)
    points = points.select("x", "y").repartition(points.sparkSession.sparkContext.defaultParallelism).persist()
    n = points.count()
    if n < k:
        raise ValueError("fewer points than medoids")
    failures = published_failures(n, k) if failures is None else failures
    bounded = Bounded(points)

    def sample(count: int) -> list[tuple[float, float]]:
        order = F.xxhash64("x", "y", F.lit(rng.getrandbits(62)))
        found = [(r["x"], r["y"]) for r in points.select("x", "y").orderBy(order, "x", "y").limit(count).collect()]
        rng.shuffle(found)
        return found

    best, least = [], float("inf")
    for _ in range(restarts):
        own, waiting = sample(k), []
        now, missed, step = cost(points, [own]).first()["cost"], 0, batch
        while missed < failures:
            size = min(step, failures - missed)
            while len(waiting) < size:
                waiting += sample(drawn)
            tries = [(rng.randrange(k), *waiting.pop()) for _ in range(size)]
            bounded.limit = now
            for (i, x, y), c in zip(tries, swap_costs(bounded, own, tries)):
                if c < now:
                    own = [*own[:i], (x, y), *own[i + 1 :]]
                    now, missed, step = c, 0, max(batch, step // 2)
                    break
                missed += 1
            else:
                step = min(most, 2 * step)
        if now < least:
            best, least = own, now
    points.unpersist()
    return best, least


def label(points: DataFrame, medoids: list[tuple[float, float]]) -> DataFrame:
    """``points`` with the number of the nearest medoid."""
    far = [F.struct(((F.col("x") - a) * (F.col("x") - a) + (F.col("y") - b) * (F.col("y") - b)).alias("d"), F.lit(i).alias("i")) for i, (a, b) in enumerate(medoids)]
    return points.withColumn("cluster_id", F.array_min(F.array(*far))["i"].cast("long"))
