"""SimHash near-duplicates: fingerprints, and links found by the generalised pigeonhole principle.

A fingerprint of 64 bits is cut into m parts. If part i is searched to distance t_i and the t_i sum to ``radius - m + 1``
(-1: part not searched), two fingerprints within ``radius`` agree to within t_i in some part i. Correlated bits are put
into the same part, so that parts are as independent as they can be, and the t_i are chosen by dynamic programming over
candidate counts estimated on a bounded sample. The sample decides the cost only, never the result: every plan finds all
links, since candidates are verified and crowded part values go through an exact search instead of pairs.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import near_copies
from .common import durable, map_rows, raw, table
from .components import connected

BITS = 64


def fingerprint(text: bytes | None, width: int = 3) -> int:
    """Majority of the bits of the hashes (XXH64, seed 42) of all shingles of ``width`` words, repeats included.

    A-Z are lower-cased and words end at ASCII white space. Fewer words: one shingle of all of them. No words: zero.
    """
    words = text.lower().split() if text else []
    if not words:
        return 0
    n = max(1, len(words) - width + 1)
    digest = xxhash.xxh64_intdigest
    if len(words) <= width:
        hashes = [digest(b" ".join(words), 42)]
    else:
        hashes = [digest(b" ".join(s), 42) for s in zip(*(words[i:] for i in range(width)))]
    counts = np.zeros(BITS, np.int64)
    packed = np.array(hashes, np.uint64).view(np.uint8).reshape(n, 8)
    for at in range(0, n, 65536):  # bits of a bounded slice at a time
        counts += np.unpackbits(packed[at : at + 65536], axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(counts * 2 > n, bitorder="little").view(np.uint64)[0])


def fingerprints(docs: DataFrame, width: int = 3) -> DataFrame:
    """``(doc_id, fp BIGINT)`` for each row of ``docs(doc_id, text)``; fp holds the 64 bits as a signed integer."""

    def make():
        def work(batch: pa.RecordBatch) -> dict:
            fps = np.array([fingerprint(t, width) for t in raw(batch, "text")], np.uint64).view(np.int64)
            return {"doc_id": batch.column("doc_id"), "fp": pa.array(fps)}

        return work

    return map_rows(docs.select(F.col("doc_id").cast("long"), F.col("text")), "doc_id long, fp long", make)


# ---------------------------------------------------------------------------------------------- plan


@dataclass(frozen=True)
class Plan:
    parts: tuple[tuple[int, ...], ...]  #: bit numbers of each part
    radii: tuple[int, ...]  #: distance searched in each part; -1: none
    cost: float


def correlated_parts(bits: np.ndarray, m: int) -> list[list[int]]:
    """Deal the bits into m parts of nearly equal width; each part grows by the free bit most correlated with it."""
    if not len(bits):
        bits = np.zeros((1, BITS))
    spread = bits.std(axis=0)
    centred = np.where(spread > 0, (bits - bits.mean(axis=0)) / np.where(spread > 0, spread, 1), 0.0)
    corr = np.abs(centred.T @ centred) / max(1, len(bits))
    free, parts = list(range(BITS)), []
    for k in range(m):
        width = len(free) // (m - k)
        part = [free.pop(int(np.argmax(corr[free][:, free].sum(axis=1))))]
        while len(part) < width:
            part.append(free.pop(int(np.argmax(corr[np.ix_(free, part)].sum(axis=1)))))
        parts.append(sorted(part))
    return parts


def _collisions(bits: np.ndarray, part: list[int]) -> float:
    weights = np.left_shift(np.uint64(1), np.arange(len(part), dtype=np.uint64))
    values = (bits[:, part].astype(np.uint64) * weights).sum(axis=1, dtype=np.uint64)
    counts = np.unique(values, return_counts=True)[1].astype(float)
    return float((counts * (counts - 1) / 2).sum())


def estimated_pairs(bits: np.ndarray, part: list[int], radius: int) -> float:
    """Pairs of the sample within ``radius`` (0 or 1) in this part; beyond, an upper estimate from the part's entropy."""
    same = _collisions(bits, part)
    if radius < 0:
        return 0.0
    if radius == 0:
        return same
    close = sum(_collisions(bits, [b for b in part if b != x]) for x in part) - (len(part) - 1) * same
    return close if radius == 1 else close * len(part) / 2


def probes(width: int, radius: int) -> int:
    return [0, 1, 1 + width, 1 + width + width * (width - 1) // 2][radius + 1]


def choose_plan(sample: np.ndarray, total: int, radius: int = 2, most_parts: int = 4) -> Plan:
    """The cheapest allocation over 1..most_parts parts: rows sent to the search plus candidate pairs, for ``total``."""
    bits = np.unpackbits(sample.astype(np.uint64).view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
    scale = (total / max(1, len(bits))) ** 2
    best: Plan | None = None
    for m in range(1, most_parts + 1):
        parts = correlated_parts(bits.astype(np.float64), m) if m > 1 else [list(range(BITS))]
        price = [
            {t: total * (probes(len(p), t) + (t > 0)) + estimated_pairs(bits, p, t) * scale for t in range(-1, radius + 1)}
            for p in parts
        ]
        reached: dict[int, tuple[float, tuple[int, ...]]] = {0: (0.0, ())}  # sum of radii so far -> cheapest choice
        for options in price:
            nxt: dict[int, tuple[float, tuple[int, ...]]] = {}
            for spent, (cost, radii) in reached.items():
                for t, c in options.items():
                    if spent + t not in nxt or cost + c < nxt[spent + t][0]:
                        nxt[spent + t] = (cost + c, (*radii, t))
            reached = nxt
        if (end := reached.get(radius - m + 1)) and (best is None or end[0] < best.cost):
            best = Plan(tuple(map(tuple, parts)), end[1], end[0])
    assert best
    return best


# ---------------------------------------------------------------------------------------------- search


def _mask(part: tuple[int, ...]) -> int:
    value = sum(1 << b for b in part)
    return value - (1 << 64) if value >= 1 << 63 else value


def _flips(part: tuple[int, ...], radius: int) -> list[int]:
    out, single = [0], [1 << b for b in part]
    if radius >= 1:
        out += single
    if radius >= 2:
        out += [x | y for i, x in enumerate(single) for y in single[:i]]
    return [v - (1 << 64) if v >= 1 << 63 else v for v in out]


def close_links(distinct: DataFrame, plan: Plan, radius: int = 2, crowded: int = 64) -> DataFrame:
    """Links ``(a, b)`` that connect exactly the fingerprints of ``distinct(fp)`` within ``radius`` = 2 bits.

    A part value held by up to ``crowded`` fingerprints yields its verified pairs. All fingerprints that touch a value
    held by more are linked through their neighbourhoods instead: each emits the 65 values within one bit, and two lie
    within two bits just if they emit a common value. At most 65 distinct fingerprints share a value, so those groups
    are bounded, the work is linear, and connectivity loses nothing.
    """
    if radius != 2:
        raise ValueError("the crowded search is written for two bits")
    search = [(k, p, t) for k, (p, t) in enumerate(zip(plan.parts, plan.radii)) if t >= 0]
    key = lambda c: F.explode(F.array(*[F.struct(F.lit(k).alias("k"), F.col(c).bitwiseAND(F.lit(_mask(p))).alias("v")) for k, p, _ in search]))
    held = distinct.select(F.col("fp").alias("b"), key("fp").alias("x")).select("b", "x.k", "x.v")
    asked = held.withColumnRenamed("b", "a")
    if any(t > 0 for *_, t in search):
        masks = F.create_map(*[y for k, p, t in search for y in (F.lit(k), F.array(*map(F.lit, _flips(p, t))))])
        asked = asked.select("a", "k", F.col("v").alias("own"), F.explode(F.element_at(masks, F.col("k"))).alias("flip"))
        asked = asked.select("a", "k", F.col("own").bitwiseXOR(F.col("flip")).alias("v"))
    sizes = held.groupBy("k", "v").agg(F.count("*").alias("n"))
    full = sizes.where(F.col("n") > crowded).select("k", "v")
    few = sizes.where(F.col("n").between(1, crowded)).select("k", "v")
    groups = held.join(few, ["k", "v"], "left_semi").groupBy("k", "v").agg(F.collect_list("b").alias("bs"))
    near = lambda b: (b > F.col("a")) & (F.bit_count(b.bitwiseXOR(F.col("a"))) <= radius)
    pairs = asked.join(groups, ["k", "v"]).select("a", F.explode(F.filter("bs", near)).alias("b"))
    dense = asked.join(full, ["k", "v"], "left_semi").select(F.col("a").alias("fp")).distinct()
    around = F.explode(F.array(*map(F.lit, _flips(tuple(range(BITS)), 1)))).alias("flip")
    meets = dense.select("fp", around).select("fp", F.col("fp").bitwiseXOR(F.col("flip")).alias("mid"))
    stars = meets.groupBy("mid").agg(F.collect_list("fp").alias("fps")).where(F.size("fps") > 1)
    spokes = stars.select(F.array_min("fps").alias("a"), F.explode("fps").alias("b")).where("a <> b")
    return pairs.union(spokes).distinct()


def near_duplicates(docs: DataFrame, width: int = 3, radius: int = 2, sample: int = 20_000) -> DataFrame:
    """``(doc_id, fp, component_id)`` for each row of ``docs(doc_id, text)``.

    component_id is the smallest doc_id reachable over fingerprints that differ in ``radius`` bits or fewer. Null and
    wordless texts have fingerprint zero and are linked like any other; repeated rows come back repeated; a null doc_id
    gets its component's id and is no candidate for it; an empty table gives no rows. Copies share a fingerprint, so a
    group of copies of any size is one node of the search. ``sample``: fingerprints on which costs are estimated.
    """
    rows = durable(fingerprints(docs, width))
    nodes = rows.groupBy("fp").agg(F.min("doc_id").alias("first"))
    distinct = durable(nodes)
    total = distinct.count()
    drawn = distinct.select("fp").orderBy(F.xxhash64("fp")).limit(sample).toPandas()["fp"].to_numpy(np.int64)
    plan = choose_plan(drawn.view(np.uint64), total, radius)
    roots = connected(durable(close_links(distinct.select("fp"), plan, radius)))
    member = roots.withColumnRenamed("node", "fp").join(distinct, "fp")
    lowest = member.groupBy("root").agg(F.min("first").alias("low"))
    linked = member.join(lowest, "root").select("fp", "low")
    known = distinct.join(linked, "fp", "left").select("fp", F.coalesce("low", "first").alias("component_id"))
    return rows.join(known, "fp").select("doc_id", "fp", "component_id")


def keep_first(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` whose doc_id is the smallest of its component of ``near_duplicates``, with all their columns.

    Repeated doc_ids and rows without one are treated as in ``keep_one``.
    """
    found = near_duplicates(docs.where("doc_id is not null").select("doc_id", "text"))
    return _rows(docs, found.where("doc_id = component_id").select("doc_id").distinct())


def keep_one(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` whose doc_id is the smallest of its component of near copies, with all their columns.

    Near copies share 0.8 of their five-word shingles (``near_copies``), a wider notion than the two bits of
    ``near_duplicates``. Of rows that repeat a kept doc_id the one with the smallest text stays (null first, then by the
    other plain columns in order). Rows without a doc_id cannot be named by a component and stay.
    """
    found = near_copies.components(docs.where("doc_id is not null"))
    return _rows(docs, found.where("node = component_id").select(F.col("node").alias("doc_id")).distinct())


def _rows(docs: DataFrame, kept: DataFrame) -> DataFrame:
    """One row of ``docs`` for each doc_id of ``kept``, and the rows without a doc_id."""
    plain = [c for c, kind in docs.dtypes if kind.split("(")[0] in ("string", "bigint", "int", "double", "float", "boolean", "date", "timestamp", "decimal")]
    order = F.struct("text", *[F.col(f"`{c}`") for c in plain if c not in ("text", "doc_id")])
    whole = F.struct(*[F.col(f"`{c}`") for c in docs.columns])
    one = docs.join(kept, "doc_id", "left_semi").groupBy("doc_id").agg(F.min_by(whole, order).alias("row")).select("row.*")
    return one.unionByName(docs.where("doc_id is null")).select(*[f"`{c}`" for c in docs.columns])


def query(spark, sf_dir: str) -> DataFrame:
    """Every document's fingerprint (16 hex digits) and component."""
    found = near_duplicates(table(spark, sf_dir, "documents", "doc_id", "text"))
    return found.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")
