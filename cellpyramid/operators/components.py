"""Connected components of links: union-find on the driver for a checked small number, contraction rounds beyond."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def durable(df: DataFrame) -> DataFrame:
    """Cut lineage with a reliable checkpoint in the session's shared folder."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def shared_folder(spark: SparkSession) -> str:
    """The folder that all executors share, from spark.checkpoint.dir. Where it is unset, a private one in local mode, and an
    error on a cluster, whose executors would each see another folder."""
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir")
    if sc.getCheckpointDir() is None:
        if not named and not sc.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="checkpoint-"))
    return (named or sc.getCheckpointDir()).rstrip("/")


def distributed(links: DataFrame, max_rounds: int = 200) -> DataFrame:
    """``(node, root)`` of every node in ``links(a, b)``: nodes hook to their smallest neighbour in the order of a bijective
    hash, links are relabelled and contracted, and the hooks of all rounds are composed. No group meets in one task."""
    h = lambda c: F.xxhash64(F.col(c).cast("long"))
    pairs = links.where("a <> b").select(F.col("a").cast("long").alias("a"), F.col("b").cast("long").alias("b"))
    edges = durable(pairs.select(h("a").alias("u"), h("b").alias("v")).distinct())
    found = pairs.select(F.col("a").alias("node")).union(pairs.select("b")).distinct().select("node", h("node").alias("r"))
    hooks = []
    for _ in range(max_rounds):
        if edges.isEmpty():
            break
        both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        hook = durable(both.groupBy("u").agg(F.min("v").alias("p")).select("u", F.least("u", "p").alias("p")))
        hooks.append(hook)
        half = edges.join(hook, "u").select(F.col("p").alias("u"), F.col("v").alias("w"))
        edges = durable(half.join(hook.select(F.col("u").alias("w"), F.col("p").alias("v")), "w").select("u", "v").where("u <> v").distinct())
    else:
        raise RuntimeError(f"links are not contracted after {max_rounds} rounds")
    for hook in hooks:
        found = found.join(hook, F.col("r") == F.col("u"), "left").select("node", F.coalesce("p", "r").alias("r"))
    return found.withColumnRenamed("r", "root")


def driver(links: DataFrame) -> DataFrame:
    """The same by union-find; the caller has checked the number of links."""
    parent: dict[int, int] = {}

    def find(x: int) -> int:
        root = x
        while parent.setdefault(root, root) != root:
            root = parent[root]
        while parent[x] != root:
            parent[x], x = root, parent[x]
        return root

    for a, b in links.select(F.col("a").cast("long"), F.col("b").cast("long")).collect():
        ra, rb = find(a), find(b)
        if ra != rb:
            parent[max(ra, rb)] = min(ra, rb)
    rows = [(x, find(x)) for x in list(parent)]
    return links.sparkSession.createDataFrame(rows, "node long, root long")


def connected(nodes: DataFrame, links: DataFrame, engine: str = "auto", most: int = 400_000) -> DataFrame:
    """``(node, component)`` for every row of ``nodes(node)``; component is its smallest node."""
    if engine not in ("auto", "driver", "distributed"):
        raise ValueError(f"no engine named {engine}")
    if engine == "auto":
        engine = "driver" if links.limit(most + 1).count() <= most else "distributed"
    roots = driver(links) if engine == "driver" else distributed(links)
    lowest = roots.groupBy("root").agg(F.min("node").alias("low"))
    own = roots.join(lowest, "root").select("node", "low")
    return nodes.join(own, "node", "left").select("node", F.coalesce("low", "node").alias("component"))
