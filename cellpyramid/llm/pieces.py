"""SentencePiece encoding and decoding with shared-prefix forward passes.

Text is normalised as the model says (spaces to marks, a mark in front) and cut into marked words: no piece crosses from
an unmarked character to a mark. The distinct words of a batch are sorted, which lays out their trie, and are traversed
depth-first: the forward values of the prefix that a word shares with the one before are reused, and only those of its
own suffix are computed.

Two kinds of model are read. A unigram model's forward value is the best sum of scores (Viterbi). A byte-pair model, such
as the public one here, does not segment by the best sum, and Viterbi over its scores gives other ids than the model's
own encoder; its forward value is the last piece of the one segmentation of the prefix in which every two neighbouring
pieces are stable, that is, merging their joined text gives these two pieces again. That segmentation is what merging
the whole word gives, so the ids are the model's own, and the recurrence over prefixes is the same.
"""

from __future__ import annotations

import heapq
import os
import re
from collections.abc import Iterable
from dataclasses import dataclass, field
from itertools import chain

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import map_rows, table

MARK = "▁"
_WORDS = re.compile(f"{MARK}*[^{MARK}]+|{MARK}+")
DEFAULT_MODEL = os.environ.get("SENTENCEPIECE_MODEL", "/opt/tokenizers/piece_bpe_32k.model")


def _wire(data: bytes):
    """Fields of a protocol-buffer message: number, value."""
    at = 0

    def varint() -> int:
        nonlocal at
        value = shift = 0
        while True:
            byte = data[at]
            at += 1
            value |= (byte & 127) << shift
            shift += 7
            if byte < 128:
                return value

    while at < len(data):
        tag = varint()
        if tag & 7 == 0:
            yield tag >> 3, varint()
        else:
            size = varint() if tag & 7 == 2 else 4 if tag & 7 == 5 else 8
            yield tag >> 3, data[at : at + size]
            at += size


@dataclass
class Model:
    kind: str  #: "unigram" or "bpe"
    ids: dict[str, int]  #: ordinary pieces
    scores: dict[str, float]
    texts: list[str]  #: text of every id
    byte_ids: dict[int, int]
    bytes_of: dict[int, int]
    unknown: int
    hidden: frozenset[int]  #: control pieces: no text
    prefix: bool  #: a mark in front of the text
    longest: int = 0
    plain: list[bytes] = field(default_factory=list)  #: what every id stands for in a text

    @classmethod
    def load(cls, path: str) -> Model:
        """Read a model file. Models that rewrite characters or collapse spaces are refused rather than read wrongly."""
        with open(path, "rb") as f:
            data = f.read()
        import struct

        texts, ids, scores, byte_ids, hidden, unknown = [], {}, {}, {}, set(), 0
        kind, prefix = 1, True
        for number, value in _wire(data):
            if number == 1:
                one = dict(_wire(value))
                text, score, role = one[1].decode(), struct.unpack("<f", one.get(2, b"\0\0\0\0"))[0], one.get(3, 1)
                k = len(texts)
                texts.append(text)
                if role == 6:
                    byte_ids[int(text[3:5], 16)] = k
                elif role == 2:
                    unknown = k
                elif role == 3:
                    hidden.add(k)
                elif role in (1, 4):
                    ids[text], scores[text] = k, score
            elif number == 2:
                kind = dict(_wire(value)).get(3, 1)
            elif number == 3:
                spec = dict(_wire(value))
                prefix = bool(spec.get(3, 1))
                if spec.get(2) or spec.get(4, 1):
                    raise ValueError("models that rewrite characters or collapse spaces are not supported")
        if kind not in (1, 2):
            raise ValueError("only unigram and byte-pair models are supported")
        own = cls("unigram" if kind == 1 else "bpe", ids, scores, texts, byte_ids, {v: k for k, v in byte_ids.items()}, unknown, frozenset(hidden), prefix)
        own.longest = max(map(len, ids), default=1)
        own.plain = [
            bytes([own.bytes_of[k]]) if k in own.bytes_of else b"" if k in hidden else " ⁇ ".encode() if k == unknown else t.replace(MARK, " ").encode()
            for k, t in enumerate(texts)
        ]
        return own


def merged(model: Model, text: str) -> list[str]:
    """Byte-pair merging: again and again the neighbours whose joined piece scores best, the leftmost of equals."""
    parts = list(text)
    after, before = list(range(1, len(parts) + 1)), list(range(-1, len(parts) - 1))
    heap: list = []

    def offer(i: int) -> None:
        j = after[i]
        if i >= 0 and j < len(parts) and (s := model.scores.get(parts[i] + parts[j])) is not None:
            heapq.heappush(heap, (-s, i, j, parts[i], parts[j]))

    for i in range(len(parts) - 1):
        offer(i)
    while heap:
        _, i, j, a, b = heapq.heappop(heap)
        if parts[i] != a or after[i] != j or j >= len(parts) or parts[j] != b:
            continue
        parts[i], parts[j] = a + b, ""
        after[i] = after[j]
        if after[i] < len(parts):
            before[after[i]] = i
        offer(i)
        if before[i] >= 0:
            offer(before[i])
    return [p for p in parts if p]


def _last_merge(model: Model, piece: str) -> tuple[str, str] | None:
    if len(piece) < 2:
        return None
    for k in range(1, len(piece)):
        a, b = piece[:k], piece[k:]
        if (len(a) == 1 or a in model.ids) and (len(b) == 1 or b in model.ids):
            blind = Model(model.kind, model.ids, {p: s for p, s in _inside(model, piece).items()}, [], {}, {}, 0, frozenset(), False)
            return tuple(merged(blind, piece))  # all merges but the last
    return None


def _inside(model: Model, piece: str) -> dict[str, float]:
    """Scores of the pieces inside a piece, without its own."""
    n = len(piece)
    spans = {piece[i:j] for i in range(n) for j in range(i + 2, n + 1)} - {piece}
    return {p: model.scores[p] for p in spans if p in model.scores}


class Encoder:
    """Ids of words, with bounded caches."""

    def __init__(self, model: Model, cached: int = 100_000):
        self.model, self.cached = model, cached
        self.stable: dict[tuple[str, str], bool] = {}
        self.halves: dict[str, tuple[str, str] | None] = {}
        self.made: frozenset[str] = frozenset(p for p in model.ids if len(merged(model, p)) == 1) if model.kind == "bpe" else frozenset()
        self.ends: dict = {}  #: trie of the pieces that merging makes, from their last character backwards
        for p in self.made:
            node = self.ends
            for ch in reversed(p):
                node = node.setdefault(ch, {})
            node[""] = p
        self.words: dict[str, tuple[int, ...]] = {}
        self.older: dict[str, tuple[int, ...]] = {}
        self.spans: dict[int, list[int]] = {}

    # -- words ---------------------------------------------------------------------------------------

    def ids(self, pieces: Iterable[str]) -> list[int]:
        out, known = [], self.model.ids
        for p in pieces:
            k = known.get(p)
            if k is not None:
                out.append(k)
            elif self.model.byte_ids:
                out.extend(self.model.byte_ids[b] for b in p.encode())
            else:
                out.append(self.model.unknown)
        return out

    def _split(self, piece: str) -> tuple[str, str] | None:
        """The two pieces whose merge makes this one; None for a character, and for a piece that merging never makes."""
        if piece not in self.halves:
            self.halves[piece] = _last_merge(self.model, piece)
        return self.halves[piece]

    def _stable(self, a: str, b: str) -> bool:
        """Whether merging a + b leaves a and b: undo both sides' merges, latest first, looking for one across the border."""
        scores, limit, ties = self.model.scores, float("-inf"), False
        while True:
            across = scores.get(a + b)
            if across is not None and (across > limit or ties and across == limit):
                return False
            left, right = self._split(a), self._split(b)
            if left is None and right is None:
                return True
            # the worse of the two last merges came later, of equals the right one; the border wins ties against its right
            ties = left is None or right is not None and scores[b] <= scores[a]
            if ties:
                limit, b = scores[b], right[0]
            else:
                limit, a = scores[a], left[1]

    def encode_sorted(self, words: list[str]) -> dict[str, tuple[int, ...]]:
        """Ids of distinct words in sorted order; each reuses the forward values of the prefix shared with the last."""
        back: list = [("", 0.0)]  # back[i]: the last piece of the first i characters, and the forward score
        step = self._stable_pieces if self.model.kind == "bpe" else self._best_sums
        last, out = "", {}
        for word in words:
            shared = 0
            for x, y in zip(last, word):
                if x != y:
                    break
                shared += 1
            del back[shared + 1 :]
            step(word, back)
            pieces, end = [], len(word)
            while end:
                pieces.append(back[end][0])
                end -= len(pieces[-1])
            out[word] = tuple(self.ids(reversed(pieces)))
            last = word
        return out

    def _stable_pieces(self, word: str, back: list) -> None:
        """Forward values of a byte-pair model for the prefixes of ``word`` that ``back`` does not have yet."""
        ends, stable = self.ends, self.stable
        for end in range(len(back), len(word) + 1):
            node, at, found = ends, end, word[end - 1]  # a character without a piece stands alone
            while at:
                at -= 1
                node = node.get(word[at])
                if node is None:
                    break
                piece = node.get("")
                if piece is not None:
                    before = back[at][0]
                    ok = stable.get((before, piece)) if before else True
                    if ok is None:
                        if len(stable) >= 3 * self.cached:
                            stable.clear()
                        ok = stable[before, piece] = self._stable(before, piece)
                    if ok:
                        found = piece
                        break
            back.append((found, 0.0))

    def _best_sums(self, word: str, back: list) -> None:
        """Forward values of a unigram model: the piece that ends the best segmentation, and its sum of scores."""
        for end in range(len(back), len(word) + 1):
            back.append(self._score_step(word, end, back))

    def _score_step(self, word: str, end: int, back: list) -> tuple[str, float]:
        best, value = word[end - 1], float("-inf")
        for start in range(max(0, end - self.model.longest), end):
            piece = word[start:end]
            s = self.model.scores.get(piece)
            if s is not None and back[start][1] + s > value:
                best, value = piece, back[start][1] + s
        if value == float("-inf"):
            value = back[end - 1][1] + min(self.model.scores.values(), default=0.0) - 10.0
        return best, value

    # -- texts ---------------------------------------------------------------------------------------

    def blanks(self, n: int) -> list[int]:
        """Ids of n marks in a row that nothing follows into: equal scores merge from the left."""
        if n not in self.spans:
            if self.model.kind != "bpe":
                return list(self.encode_sorted([MARK * n])[MARK * n])
            if len(self.spans) > 4096:
                self.spans.clear()
            self.spans[n] = self.ids(merged(self.model, MARK * n))
        return self.spans[n]

    def split(self, text: str) -> list[str]:
        """Marked words: runs of other characters, each with the marks before it; marks at the end by themselves."""
        return _WORDS.findall(((MARK if self.model.prefix else "") + text).replace(" ", MARK)) if text else []

    def _learn(self, fresh: set[str]) -> None:
        """Ids of words not seen yet. In a byte-pair model a word's last mark may merge into it, the marks before may not."""
        if self.model.kind != "bpe":
            self.words |= self.encode_sorted(sorted(fresh))
            return
        bare = {w: w.lstrip(MARK) for w in fresh}
        own = self.encode_sorted(sorted({MARK + b if len(b) < len(w) else b for w, b in bare.items() if b}))
        mark = self.model.ids.get(MARK)
        for w, b in bare.items():
            marks = len(w) - len(b)
            if not b:
                self.words[w] = tuple(self.blanks(marks))
            elif marks < 2:
                self.words[w] = own[w]
            elif (ids := own[MARK + b])[0] == mark:  # the mark merged with nothing, so it joins the others
                self.words[w] = (*self.blanks(marks), *ids[1:])
            else:
                self.words[w] = (*self.blanks(marks - 1), *ids)

    def encode_batch(self, texts: list[str | None]) -> list[list[int] | None]:
        """Ids of each text; null stays null."""
        cut = [None if t is None else self.split(t) for t in texts]
        seen = set().union(*filter(None, cut))
        fresh = seen - self.words.keys()
        if len(self.words) + len(fresh) > self.cached:  # a new generation; words still in use come along from the last
            self.older, self.words, fresh = self.words, {}, seen
        known = fresh & self.older.keys()
        self.words.update((w, self.older[w]) for w in known)
        self._learn(fresh - known)
        ids = self.words.__getitem__
        return [None if c is None else list(chain.from_iterable(map(ids, c))) for c in cut]


def decode(model: Model, ids: Iterable[int]) -> str:
    """Text of ids: marks to spaces, byte pieces to bytes, the mark in front dropped."""
    text = b"".join(map(model.plain.__getitem__, ids)).decode("utf-8", "replace")
    return text[1:] if model.prefix and text.startswith(" ") else text


_LOADED: dict[str, Encoder] = {}


def _encoder(path: str, data: Model | None = None) -> Encoder:
    if path not in _LOADED:
        _LOADED[path] = Encoder(data or Model.load(path))
    return _LOADED[path]


def _batches(texts: list[str | None], most_chars: int = 1_000_000):
    """Consecutive slices of bounded text, at least one text each."""
    start = size = 0
    for k, t in enumerate(texts):
        size += len(t or "")
        if size >= most_chars:
            yield texts[start : k + 1]
            start, size = k + 1, 0
    if start < len(texts):
        yield texts[start:]


def encode(docs: DataFrame, model_path: str = DEFAULT_MODEL) -> DataFrame:
    """``(doc_id, n_tokens, token_ids, round_trip)`` for each row of ``docs(doc_id, text)``.

    round_trip: decoding gives the text back, as it does unless the text itself holds the mark U+2581. A null text has
    null in all three; an empty one has no ids. Repeated rows come back repeated; extra columns are ignored. Every
    executor needs the model file at ``model_path``.
    """

    def make():
        encoder = _encoder(model_path)

        def work(batch: pa.RecordBatch) -> dict:
            texts = batch.column("text").to_pylist()
            ids = [x for part in _batches(texts) for x in encoder.encode_batch(part)]
            back = [None if i is None else decode(encoder.model, i) == t for i, t in zip(ids, texts)]
            return {"doc_id": batch.column("doc_id"), "n_tokens": [None if i is None else len(i) for i in ids], "token_ids": ids, "round_trip": back}

        return work

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    return map_rows(rows, "doc_id long, n_tokens long, token_ids array<int>, round_trip boolean", make)


def query(spark, sf_dir: str) -> DataFrame:
    """Ids of every whole text, each decoded again."""
    return encode(table(spark, sf_dir, "documents", "doc_id", "text"))
