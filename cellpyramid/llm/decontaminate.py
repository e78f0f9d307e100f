"""Benchmark decontamination: size-partitioned MinHash containment search, verified by exact shingle containment.

Benchmark items are partitioned by their number of shingles (classes of powers of two). For a class of size S a document
is cut into blocks of S shingles, and every two neighbouring blocks form a window, so an item lies whole inside some
window of about its own size and the containment threshold means a high similarity to that window, however long the
document is. Blocks of 2S are pairs of blocks of S, so the signatures of all classes come from one pass over the hashes.
A window's signature is a one-permutation MinHash (the smallest hash in each of 64 bins); one common value makes a
candidate. For items with s shared shingles in a window of up to 2S the chance to miss is below 1e-6 at containment 0.8;
classes up to 16 shingles use the whole set as signature and miss nothing. Items of fewer than five words are one shingle of
their own length, looked up among all runs of so many words. Candidates are verified on exact shingles.

A benchmark of up to ``most_chars`` characters is sent to all tasks as an index. A larger one is joined: signature values of
items meet those of documents that pass a bit filter of fixed size over the items' values, and the pairs that meet are
verified text by text. Either way the documents are read a fixed number of times, however large the benchmark is.
"""

from __future__ import annotations

import zlib
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import durable, map_rows, plain_words, raw, small_batches, table

WIDTH, LEAST = 5, 0.8
BINS = 64
_ODD, _NONE = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xFFFFFFFFFFFFFFFF)


def shingles(words: list[bytes], width: int = WIDTH) -> list[bytes]:
    """All shingles in order; a shorter text is one shingle of all its words, an empty one has none."""
    if len(words) < width:
        return [b" ".join(words)] if words else []
    return [b" ".join(s) for s in zip(*(words[i:] for i in range(width)))]


def span_hashes(words: list[bytes], width: int = WIDTH) -> np.ndarray:
    """A 64-bit hash of each shingle, a polynomial over its words' checksums, mixed. Equal shingles, equal hashes."""
    if len(words) < width:
        return np.empty(0, np.uint64)
    w = np.fromiter(map(zlib.crc32, words), np.uint64, len(words))
    n = len(words) - width + 1
    h = w[:n].copy()
    for k in range(1, width):
        h *= _ODD
        h += w[k : n + k]
    h *= _ODD
    h ^= h >> np.uint64(29)
    h *= np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(32)
    return h


def size_class(n: int) -> int:
    return max(3, (n - 1).bit_length())


def signatures(words: list[bytes]) -> tuple[int, np.ndarray]:
    """Class and signature values of an item: minus its number of words if they are fewer than a shingle's."""
    if len(words) < WIDTH:
        return -len(words), span_hashes(words, len(words))
    c, h = size_class(len(frozenset(shingles(words)))), np.unique(span_hashes(words))
    if c > 4:
        h = _bin_minima(h, np.zeros(len(h), np.int64), 1)[0]
    return c, h[h != _NONE]


def window_values(words: list[bytes], classes: list[int]) -> Iterator[tuple[int, np.ndarray]]:
    """For each of the sorted classes, the values that items of the class are looked up by."""
    h = span_hashes(words)
    level, blocks = 0, None
    for c in classes:
        if c < 0:
            yield c, span_hashes(words, -c)
        elif not len(h):
            return
        elif c <= 4:
            yield c, h
        else:
            if blocks is None:
                level, blocks = c, _bin_minima(h, np.arange(len(h)) >> c, (len(h) + (1 << c) - 1) >> c)
            while level < c:
                if len(blocks) % 2:
                    blocks = np.concatenate([blocks, np.full((1, BINS), _NONE)])
                blocks, level = np.minimum(blocks[0::2], blocks[1::2]), level + 1
            yield c, (np.minimum(blocks[:-1], blocks[1:]) if len(blocks) > 1 else blocks).ravel()


def runs(words: list[bytes], width: int) -> set[bytes]:
    """Distinct shingles of ``width`` words."""
    return {b" ".join(s) for s in zip(*(words[i:] for i in range(width)))}


def shared(item: frozenset[bytes], width: int, words: list[bytes], sets: dict[int, set[bytes]]) -> int:
    """How many of an item's shingles, of ``width`` words each, a document has; ``sets`` keeps the document's by width."""
    if width not in sets:
        sets[width] = runs(words, width)
    return sum(s in sets[width] for s in item)


class Index:
    """Items of a bounded benchmark: values of each size class, and the items' exact shingles."""

    def __init__(self, items: list[tuple[int, str]]):
        self.exact: list[frozenset[bytes]] = []
        self.ids: list[int] = []
        self.widths: list[int] = []
        values: dict[int, dict[int, list[int]]] = defaultdict(lambda: defaultdict(list))
        for item_id, text in items:
            words = plain_words(text.encode())
            own = frozenset(shingles(words))
            if not own:
                continue
            k = len(self.ids)
            self.ids.append(item_id)
            self.exact.append(own)
            self.widths.append(min(len(words), WIDTH))
            c, found = signatures(words)
            for v in found:
                values[c][int(v)].append(k)
        self.classes = {}
        for c, own in sorted(values.items()):
            bits = np.zeros(1 << 20, bool)
            bits[np.array([v & 0xFFFFF for v in own])] = True
            self.classes[c] = (bits, dict(own))

    def candidates(self, words: list[bytes]) -> set[int]:
        """Items that share a signature value of their class with some window of a document."""
        found: set[int] = set()
        for c, values in window_values(words, list(self.classes)):
            bits, own = self.classes[c]
            for v in set(values[bits[(values & np.uint64(0xFFFFF)).astype(np.int64)]].tolist()):
                found.update(own.get(v, ()))
        return found

    def matches(self, words: list[bytes], least: float) -> Iterator[tuple[int, int, int]]:
        """``(item_id, shared shingles, shingles)`` of every item contained in the document by ``least`` or more."""
        sets: dict[int, set[bytes]] = {}
        for k in sorted(self.candidates(words)):
            n, has = len(self.exact[k]), shared(self.exact[k], self.widths[k], words, sets)
            if has >= least * n:
                yield self.ids[k], has, n


def _bin_minima(h: np.ndarray, block: np.ndarray, blocks: int) -> np.ndarray:
    out = np.full(blocks * BINS, _NONE)
    np.minimum.at(out, block * BINS + (h >> np.uint64(58)).astype(np.int64), h)
    return out.reshape(blocks, BINS)


SCHEMA = "doc_id long, item_id long, shared long, item_shingles long"


def _bounded(items: DataFrame, most_chars: int) -> list[tuple[int, str]] | None:
    """The items, if their texts have at most ``most_chars`` characters together."""
    size = items.agg(F.sum(F.char_length("text") + 16).alias("n")).first()["n"] or 0
    return [(r["item_id"], r["text"]) for r in items.collect()] if size <= most_chars else None


def _usable(items: DataFrame) -> DataFrame:
    return items.where("item_id is not null and text is not null").select(F.col("item_id").cast("long").alias("item_id"), "text")


def contained(docs: DataFrame, items: DataFrame, least: float = LEAST, most_chars: int = 8_000_000) -> DataFrame:
    """``(doc_id, item_id, shared, item_shingles, containment)``: items with ``least`` of their distinct shingles in a document.

    Shingles are five lower-cased words; an item of fewer words is one shingle of its length. Null or wordless texts on
    either side match nothing; repeated rows repeat their matches; no items: no rows. Items of up to ``most_chars``
    characters are sent to all tasks; more are joined with the documents by their signatures.
    """
    docs, items = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), _usable(items)
    known = _bounded(items, most_chars)
    if known is None:
        found = joined(docs, items, least).select("doc_id", "item_id", "shared", "item_shingles")
    else:
        sent = docs.sparkSession.sparkContext.broadcast(known)

        def make():
            index = Index(sent.value)

            def work(batch: pa.RecordBatch) -> dict:
                rows = [
                    (d, *m)
                    for d, t in zip(batch.column("doc_id").to_pylist(), raw(batch, "text"))
                    for m in index.matches(plain_words(t), least)
                ]
                return dict(zip(("doc_id", "item_id", "shared", "item_shingles"), map(list, zip(*rows)) if rows else ([],) * 4))

            return work

        found = map_rows(docs, SCHEMA, make)
    return found.withColumn("containment", F.col("shared") / F.col("item_shingles"))


def joined(docs: DataFrame, items: DataFrame, least: float, filter_bits: int = 27) -> DataFrame:
    """``contained`` for a benchmark of any size, with ``rid``, a digest of the document's text.

    The filter has 2**filter_bits bits, so what passes the driver and is sent to the tasks does not grow with the items. It
    decides only how many values are shuffled.
    """
    spark = docs.sparkSession
    items = durable(items.withColumn("r", F.monotonically_increasing_id()))

    def item_values():
        def work(batch: pa.RecordBatch) -> dict:
            rows = [(r, c, v) for r, t in zip(batch.column("r").to_pylist(), raw(batch, "text")) if (w := plain_words(t)) for c, own in [signatures(w)] for v in own.view(np.int64).tolist()]
            return dict(zip(("r", "c", "v"), map(list, zip(*rows)) if rows else ([],) * 3))

        return work

    values = durable(map_rows(items, "r long, c int, v long", item_values))
    classes = sorted(r["c"] for r in values.select("c").distinct().collect())  # one for each power of two
    place = F.col("v").bitwiseAND(F.lit((1 << filter_bits) - 1))
    words = values.groupBy(F.shiftright(place, 6).alias("at")).agg(F.bit_or(F.expr("shiftleft(1L, cast(v & 63 as int))")).alias("bits")).toArrow()
    bits = np.zeros(1 << (filter_bits - 6), np.uint64)
    bits[words.column("at").to_numpy()] = words.column("bits").to_numpy().view(np.uint64)
    sent = spark.sparkContext.broadcast(bits)

    def doc_values():
        known, low = sent.value, np.uint64((1 << filter_bits) - 1)

        def work(batch: pa.RecordBatch) -> dict:
            rows = []
            for rid, t in zip(batch.column("rid").to_pylist(), raw(batch, "text")):
                for c, v in window_values(plain_words(t), classes):
                    at = v & low
                    hit = v[(known[(at >> np.uint64(6)).astype(np.int64)] >> (at & np.uint64(63))) & np.uint64(1) == 1]
                    rows += [(rid, c, x) for x in np.unique(hit[hit != _NONE]).view(np.int64).tolist()]
            return dict(zip(("rid", "c", "v"), map(list, zip(*rows)) if rows else ([],) * 3))

        return work

    named = docs.withColumn("rid", F.md5(F.col("text").cast("binary")))
    hits = map_rows(named.select("rid", "text"), "rid string, c int, v long", doc_values).distinct()
    pairs = hits.join(values, ["c", "v"]).select("rid", "r").distinct()
    both = pairs.join(items.select("r", "item_id", F.col("text").alias("item")), "r").join(named, "rid")

    def verify():
        last: list = [None, [], {}]  # digest, words and shingles of the last document

        def work(batch: pa.RecordBatch) -> dict:
            rows = []
            for d, rid, i, item, text in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "rid", "item_id", "item", "text"))):
                if rid != last[0]:
                    last[:] = [rid, plain_words(text.encode()), {}]
                words = plain_words(item.encode())
                own = frozenset(shingles(words))
                has = shared(own, min(len(words), WIDTH), last[1], last[2])
                if has >= least * len(own):
                    rows.append((d, i, has, len(own), rid))
            return dict(zip(("doc_id", "item_id", "shared", "item_shingles", "rid"), map(list, zip(*rows)) if rows else ([],) * 5))

        return work

    return map_rows(both.select("doc_id", "rid", "item_id", "item", "text"), SCHEMA + ", rid string", verify)


def drop_contaminated(docs: DataFrame, items: DataFrame, least: float = LEAST, most_chars: int = 8_000_000) -> DataFrame:
    """The rows of ``docs`` that contain no item by ``least`` or more, with all their columns; rows of null text stay."""
    items = _usable(items)
    known = _bounded(items, most_chars)
    if known is None:
        found = joined(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), items, least).select(F.col("rid").alias("__rid")).distinct()
        return docs.join(found, F.md5(docs["text"].cast("binary")) == F.col("__rid"), "left_anti")
    small_batches(docs.sparkSession)
    return docs.where(_clean(docs.sparkSession.sparkContext.broadcast(known), least)("text")) if known else docs


def _clean(sent, least: float):
    @F.pandas_udf("boolean")
    def clean(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        index = Index(sent.value)  # once for each task
        for texts in batches:
            yield pd.Series([not any(index.matches(plain_words(t.encode() if t else None), least)) for t in texts], dtype=bool)

    return clean


def query(spark, sf_dir: str) -> DataFrame:
    """Every document and benchmark item of which it holds four fifths."""
    return contained(table(spark, sf_dir, "documents", "doc_id", "text"), table(spark, sf_dir, "benchmark", "item_id", "text"))
