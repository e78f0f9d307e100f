"""Near copies: pairs of texts whose sets of five-word shingles have a Jaccard similarity of 0.8 or more.

Texts with equal sets are one node. Nodes that share the hash of a band of least hash values (MinHash) are candidates, and
every link is checked on the sets themselves, so a link is never wrong; a pair of similarity s is missed with chance
(1 - s^rows)^bands, 4e-7 at 0.8. Of a crowd that shares a band, members are compared with one of them first, the one with fewest
shingles of its own, and then with four times as many each round, only as far as they are not connected yet and as their
shingles of their own allow the similarity. Crowds that connect cost linear work, crowds just below the similarity up to the
square of those members that could be similar; no candidate is left out.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import durable, map_rows, raw
from .components import connected


@dataclass(frozen=True)
class Settings:
    width: int = 5  #: words of a shingle
    similarity: float = 0.8
    bands: int = 28
    rows: int = 4  #: least hash values of a band
    crowded: int = 16  #: up to so many nodes of a band are compared all with all at once
    broadcast: int = 200_000  #: up to so many ids are sent to all tasks instead of dealing out the texts


def shingles(text: bytes | None, width: int = 5) -> np.ndarray:
    """Distinct hashes (XXH64, seed 42) of the shingles in order; words as in ``simhash.fingerprint``, a shorter text is one shingle."""
    words = text.lower().split() if text else []
    if not words:
        return np.zeros(0, np.uint64)
    spans = zip(*(words[i:] for i in range(width))) if len(words) > width else [words]
    return np.unique(np.fromiter((xxhash.xxh64_intdigest(b" ".join(s), 42) for s in spans), np.uint64))


def band_hashes(found: np.ndarray, own: Settings, slice_size: int = 4096) -> list[int]:
    """A signed 64-bit hash of each band of least values; none for an empty set."""
    if not len(found):
        return []
    rng = np.random.default_rng(17)
    k = own.bands * own.rows
    scale, shift = rng.integers(0, 2**64, k, np.uint64) | np.uint64(1), rng.integers(0, 2**64, k, np.uint64)
    least = np.full(k, 2**64 - 1, np.uint64)
    for at in range(0, len(found), slice_size):
        part = found[at : at + slice_size, None]
        least = np.minimum(least, ((part ^ (part >> np.uint64(29))) * scale + shift).min(axis=0))
    packed, size = least.tobytes(), 8 * own.rows
    hashes = [xxhash.xxh64_intdigest(packed[i * size : (i + 1) * size], i) for i in range(own.bands)]
    return np.array(hashes, np.uint64).view(np.int64).tolist()


def signatures(docs: DataFrame, own: Settings) -> DataFrame:
    """``(doc_id, digest, size, bands)`` of each row of ``docs(doc_id, text)``; texts of equal sets share a digest of 128 bits."""

    def make():
        def work(batch: pa.RecordBatch) -> dict:
            sets = [shingles(t, own.width) for t in raw(batch, "text")]
            return {
                "doc_id": batch.column("doc_id"), "digest": [xxhash.xxh128_digest(s.tobytes()) for s in sets],
                "size": [len(s) for s in sets], "bands": [band_hashes(s, own) for s in sets],
            }

        return work

    return map_rows(docs.select(F.col("doc_id").cast("long"), "text"), "doc_id long, digest binary, size long, bands array<long>", make)


def sets(docs: DataFrame, own: Settings) -> DataFrame:
    """``(node, found)``: the shingle hashes of each row of ``docs(doc_id, text)``."""

    def make():
        def work(batch: pa.RecordBatch) -> dict:
            return {"node": batch.column("doc_id"), "found": [shingles(t, own.width).view(np.int64) for t in raw(batch, "text")]}

        return work

    return map_rows(docs.select(F.col("doc_id").cast("long"), "text"), "node long, found array<long>", make)


def verified(docs: DataFrame, pairs: DataFrame, own: Settings) -> DataFrame:
    """The rows of ``pairs(a, b)`` whose texts are similar enough."""
    named = pairs.select(F.col("a").alias("doc_id")).union(pairs.select("b")).distinct()
    texts = durable(sets(_texts(docs, named, own), own))
    side = lambda c: texts.select(F.col("node").alias(c), F.col("found").alias(f"{c}_set"))
    both = pairs.join(side("a"), "a").join(side("b"), "b").withColumn("common", F.size(F.array_intersect("a_set", "b_set")))
    return both.where(F.col("common") >= own.similarity * (F.size("a_set") + F.size("b_set") - F.col("common"))).select("a", "b").distinct()


def unshared(docs: DataFrame, members: DataFrame, own: Settings) -> DataFrame:
    """``(node, alone)``: how many shingles of each node of ``members`` no other of these nodes has, where there are any."""
    each = sets(_texts(docs, members.select(F.col("node").alias("doc_id")).distinct(), own), own).select("node", F.explode("found").alias("x"))
    return each.groupBy("x").agg(F.count("*").alias("n"), F.min("node").alias("node")).where("n = 1").groupBy("node").agg(F.count("*").alias("alone"))


def _texts(docs: DataFrame, named: DataFrame, own: Settings) -> DataFrame:
    """The rows of ``docs`` whose doc_id is in ``named(doc_id)``."""
    named = durable(named)
    few = named.count() <= own.broadcast
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(named) if few else named, "doc_id", "left_semi")


def components(docs: DataFrame, own: Settings = Settings()) -> DataFrame:
    """``(node, component_id)``: each smallest doc_id of texts with equal sets, and the smallest that it is connected to.

    ``docs(doc_id, text)`` without null ids. Null and wordless texts have the empty set and are copies of each other. Rows
    that share a doc_id are one document.
    """
    rows = durable(signatures(docs, own))
    nodes = durable(rows.groupBy("digest").agg(F.min("doc_id").alias("node"), F.first("size").alias("size"), F.first("bands").alias("bands")))
    held = nodes.select("node", "size", F.explode("bands").alias("v"))
    of_band = Window.partitionBy("v")
    met = durable(held.withColumn("n", F.count("*").over(of_band)).where("n > 1"))
    shared = F.when(F.col("n") > own.crowded, F.col("size") - F.coalesce("alone", F.lit(0))).otherwise(F.col("size"))
    shared = met.join(unshared(docs, met.where(F.col("n") > own.crowded), own), "node", "left").select("node", "size", "v", "n", shared.alias("shared"))
    order = of_band.orderBy(F.col("size") - F.col("shared"), F.xxhash64("node"), "node", "size")
    left = durable(shared.withColumn("rank", F.row_number().over(order)))
    links, labels, low, high = None, None, 1, 2
    while True:
        last = F.when((F.col("n") <= own.crowded) & F.lit(low == 1), F.col("n") + 1).otherwise(high)
        lead = left.where((F.col("rank") >= low) & (F.col("rank") < last))
        if labels is not None:
            lead, members = _labelled(lead, labels), _labelled(left, labels)
        else:
            lead, members = (x.withColumn("label", F.col("node")) for x in (lead, left))
        pairs = lead.alias("l").join(members.alias("m"), F.col("l.v") == F.col("m.v")).where("m.rank > l.rank and m.label <> l.label")
        most = F.least("l.shared", "m.shared")  # that both can have in common
        alike = most >= own.similarity * (F.col("l.size") + F.col("m.size") - most)
        pairs = durable(pairs.where(alike).select(F.least("l.node", "m.node").alias("a"), F.greatest("l.node", "m.node").alias("b")).distinct())
        if not pairs.isEmpty():
            found = durable(verified(docs, pairs, own))
            if not found.isEmpty():
                links = found if links is None else durable(links.union(found))
                labels = durable(connected(links))
        left = left.where((F.col("n") > own.crowded) & (F.col("n") > high))
        if labels is not None:  # bands whose members are all connected are done
            apart = _labelled(left, labels).groupBy("v").agg(F.min("label").alias("x"), F.max("label").alias("y")).where("x <> y").select("v")
            left = left.join(apart, "v", "left_semi")
        left = durable(left)
        if left.isEmpty():
            break
        low, high = high, 4 * high
    if labels is None:
        return nodes.select("node", F.col("node").alias("component_id"))
    lowest = labels.groupBy("root").agg(F.min("node").alias("component_id"))
    known = labels.join(lowest, "root").select("node", "component_id")
    return nodes.select("node").distinct().join(known, "node", "left").select("node", F.coalesce("component_id", "node").alias("component_id"))


def _labelled(members: DataFrame, labels: DataFrame) -> DataFrame:
    """``members`` with the hashed root of their component, their own hash where they have none."""
    return members.join(labels, "node", "left").withColumn("label", F.coalesce("root", F.xxhash64("node"))).drop("root")
