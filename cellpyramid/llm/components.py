"""Connected components of a link table by repeated contraction."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import durable


def connected(links: DataFrame, max_rounds: int = 200) -> DataFrame:
    """Root of every node that occurs in ``links(a BIGINT, b BIGINT)``: rows ``(node, root)``.

    Each round hooks every node to its smallest neighbour, in the order of a bijective hash (so that chains of rising
    ids shrink by a constant share instead of one node), relabels the links and drops those inside one tree. The hooks
    of all rounds are composed at the end. Only sums with map-side combination and joins that can be split are used:
    a hub's links never meet in one task, and nothing but a count reaches the driver. No links: no rows.
    """
    h = lambda c: F.xxhash64(F.col(c))  # noqa: E731  a bijection on 64-bit integers
    pairs = links.where("a <> b").select("a", "b")
    edges = durable(pairs.select(h("a").alias("u"), h("b").alias("v")).distinct())
    nodes = pairs.select(F.col("a").alias("node")).union(pairs.select("b")).distinct()
    hooks: list[DataFrame] = []
    for _ in range(max_rounds):
        if edges.isEmpty():
            break
        both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        hook = durable(both.groupBy("u").agg(F.min("v").alias("p")).select("u", F.least("u", "p").alias("p")))
        hooks.append(hook)
        left = edges.join(hook, "u").select(F.col("p").alias("u"), F.col("v").alias("w"))
        right = hook.select(F.col("u").alias("w"), F.col("p").alias("v"))
        edges = durable(left.join(right, "w").select("u", "v").where("u <> v").distinct())
    else:
        raise RuntimeError(f"links are not contracted after {max_rounds} rounds")
    found = nodes.select("node", h("node").alias("r"))
    for hook in hooks:
        found = found.join(hook, F.col("r") == F.col("u"), "left").select("node", F.coalesce("p", "r").alias("r"))
    return found.withColumnRenamed("r", "root")
