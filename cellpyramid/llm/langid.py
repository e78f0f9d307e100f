"""Language identification: a bidirectional gated recurrent network over bytes, trained here by numpy.

Every position of a text gets a distribution over languages from both directions' states; the mean over all positions is
the document's. Texts are lower-cased, ASCII other than letters becomes single spaces, and the bytes are cut into windows
of fixed length that run as lanes of one batch, so memory is bounded by the lanes and not by a text.
"""

from __future__ import annotations

import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import map_rows, small_batches, table

UNKNOWN = "und"
_LETTERS = bytes(b if b >= 128 or 97 <= b <= 122 else 32 for b in range(256))


@dataclass(frozen=True)
class Settings:
    hidden: int = 12
    window: int = 64  #: bytes of a lane at prediction
    lanes: int = 2048
    piece: int = 40  #: bytes of a training window
    docs_per_language: int = 400  #: bound of the training sample, in documents of each language
    piece_chars: int = 400  #: characters drawn from each of them, at a place that its id decides
    languages: int = 256  #: most languages learned, the frequent ones first
    steps: int = 420
    batch: int = 192
    rate: float = 0.02


def letters_only(text: str | None) -> bytes:
    """Lower-cased UTF-8 with every run of ASCII non-letters as one space; empty if there is no letter."""
    if not text:
        return b""
    found = b" ".join(text.lower().encode().translate(_LETTERS).split())
    if any(97 <= b <= 122 for b in found[:64]) or found and any(c.isalpha() for c in text):
        return found
    return b""


# ---------------------------------------------------------------------------------------------- network


def _init(h: int, langs: int, rng: np.random.Generator) -> dict[str, np.ndarray]:
    one = lambda *s, by: (rng.standard_normal(s) * by).astype(np.float32)
    w = {f"{d}{g}": one(256, h, by=0.3) for d in "fb" for g in ("z", "r", "n")}
    w |= {f"{d}u{g}": one(h, h, by=h**-0.5) for d in "fb" for g in ("z", "r", "n")}
    return w | {"of": one(h, langs, by=h**-0.5), "ob": one(h, langs, by=h**-0.5), "bias": np.zeros(langs, np.float32)}


def _gate(x: np.ndarray) -> np.ndarray:
    """Piecewise-linear sigmoid: a tenth of the time of the smooth one, as accurate on held-out text."""
    return np.clip(0.25 * x + 0.5, 0, 1)


def _squash(x: np.ndarray) -> np.ndarray:
    return x / (1 + np.abs(x))


def _forward(w: dict, d: str, x: np.ndarray) -> list[tuple]:
    """States of one direction for x of (lanes, length), with what the backward pass needs."""
    lanes, length = x.shape
    h, out = np.zeros((lanes, w["of"].shape[0]), np.float32), []
    for t in range(length) if d == "f" else range(length - 1, -1, -1):
        c = x[:, t]
        z, r = _gate(w[d + "z"][c] + h @ w[d + "uz"]), _gate(w[d + "r"][c] + h @ w[d + "ur"])
        s = h @ w[d + "un"]
        n = _squash(w[d + "n"][c] + r * s)
        new = n + z * (h - n)
        out.append((t, c, h, z, r, s, n, new))
        h = new
    return out


def _backward(w: dict, d: str, trace: list[tuple], into: np.ndarray, grad: dict) -> None:
    """Backpropagation through time; into: gradient of the loss at each position's state, (length, lanes, hidden)."""
    carry = np.zeros_like(into[0])
    for t, c, h, z, r, s, n, _ in reversed(trace):
        g = into[t] + carry
        dn = g * (1 - z) * (1 - np.abs(n)) ** 2
        dz = g * (h - n) * 0.25 * ((z > 0) & (z < 1))
        dr = dn * s * 0.25 * ((r > 0) & (r < 1))
        ds = dn * r
        carry = g * z + dz @ w[d + "uz"].T + dr @ w[d + "ur"].T + ds @ w[d + "un"].T
        for gate, x, y in (("z", dz, dz), ("r", dr, dr), ("n", dn, ds)):
            np.add.at(grad[d + gate], c, x)
            grad[d + "u" + gate] += h.T @ y


def train(texts: list[bytes], labels: list[int], langs: int, s: Settings) -> dict[str, np.ndarray]:
    """Weights learned by Adam on windows of ``texts``; the same input gives the same weights."""
    rng = np.random.default_rng(7)
    w = _init(s.hidden, langs, rng)
    pieces, ys = [], []
    for text, y in zip(texts, labels):
        for at in range(0, max(1, len(text) - s.piece + 1), s.piece):
            pieces.append(np.frombuffer(text[at : at + s.piece].ljust(s.piece), np.uint8))
            ys.append(y)
    x, y = np.stack(pieces), np.array(ys)
    by_language = [np.flatnonzero(y == k) for k in range(langs)]
    by_language = [i for i in by_language if len(i)]
    m, v = ({k: np.zeros_like(a) for k, a in w.items()} for _ in range(2))
    for step in range(1, s.steps + 1):
        drawn = np.concatenate([rng.choice(i, max(1, s.batch // len(by_language))) for i in by_language])
        bx, by = x[drawn], y[drawn]
        f, b = _forward(w, "f", bx), _forward(w, "b", bx)
        hf, hb = np.stack([a[-1] for a in f]), np.stack([a[-1] for a in reversed(b)])
        p = _softmax(hf @ w["of"] + hb @ w["ob"] + w["bias"])
        p[:, np.arange(len(by)), by] -= 1
        p /= p.shape[0] * p.shape[1]
        grad = {k: np.zeros_like(a) for k, a in w.items()}
        grad["bias"] = p.sum(axis=(0, 1))
        grad["of"], grad["ob"] = np.einsum("tbh,tbl->hl", hf, p), np.einsum("tbh,tbl->hl", hb, p)
        _backward(w, "f", f, p @ w["of"].T, grad)
        _backward(w, "b", b, p @ w["ob"].T, grad)
        rate = s.rate * (1 - 0.9 * step / s.steps)
        for k in w:
            m[k] = 0.9 * m[k] + 0.1 * grad[k]
            v[k] = 0.99 * v[k] + 0.01 * grad[k] ** 2
            w[k] -= (rate * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.99**step)) + 1e-8)).astype(np.float32)
    return w


def _softmax(x: np.ndarray) -> np.ndarray:
    x = np.exp(x - x.max(axis=-1, keepdims=True))
    return x / x.sum(axis=-1, keepdims=True)


class Reader:
    """Prediction with buffers made once: position probabilities of (lanes, window) bytes, summed over each lane."""

    def __init__(self, w: dict[str, np.ndarray], s: Settings):
        self.s, self.w = s, {k: np.ascontiguousarray(a, np.float32) for k, a in w.items()}
        for d in "fb":  # the gates' slope and offset go into the weights
            for gate in ("z", "r"):
                self.w[d + gate] = self.w[d + gate] * np.float32(0.25) + np.float32(0.5)
                self.w[d + "u" + gate] = self.w[d + "u" + gate] * np.float32(0.25)

    def direction(self, d: str, x: np.ndarray) -> np.ndarray:
        """States (window, lanes, hidden); x is (window, lanes)."""
        w, (length, lanes) = self.w, x.shape
        out = np.empty((length, lanes, self.s.hidden), np.float32)
        h = np.zeros((lanes, self.s.hidden), np.float32)
        a, b, c, k = (np.empty_like(h) for _ in range(4))
        for t in range(length) if d == "f" else range(length - 1, -1, -1):
            i = x[t]
            for gate, to in (("z", a), ("r", b)):
                np.take(w[d + gate], i, axis=0, out=to, mode="clip")
                to += np.matmul(h, w[d + "u" + gate], out=k)
                np.clip(to, 0, 1, out=to)
            np.matmul(h, w[d + "un"], out=k)
            k *= b
            np.take(w[d + "n"], i, axis=0, out=c, mode="clip")
            c += k
            np.abs(c, out=k)
            k += 1
            c /= k
            np.subtract(h, c, out=k)
            k *= a
            h = np.add(c, k, out=out[t])
        return out

    def lane_sums(self, x: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """Sum of the label distributions of the first ``sizes`` positions of each lane."""
        x = np.ascontiguousarray(x.T)
        logits = self.direction("f", x).reshape(-1, self.s.hidden) @ self.w["of"]
        logits += self.direction("b", x).reshape(-1, self.s.hidden) @ self.w["ob"]
        p = np.ascontiguousarray(logits.T)  # by language: short rows are slow
        p += self.w["bias"][:, None]
        p -= p.max(axis=0)
        np.exp(p, out=p)
        p *= (np.arange(x.shape[0])[:, None] < sizes[None, :]).reshape(-1) / p.sum(axis=0)
        return p.reshape(len(p), *x.shape).sum(axis=1, dtype=np.float64).T

    def documents(self, texts: list[bytes]) -> np.ndarray:
        """Mean distribution of each text over all its positions (a row of zeros for an empty one)."""
        t, langs = self.s.window, len(self.w["bias"])
        total = np.zeros((len(texts), langs))
        owner: list[int] = []
        parts: list[bytes] = []

        def flush() -> None:
            block = np.frombuffer(b"".join(p.ljust(t) for p in parts), np.uint8).reshape(-1, t)
            np.add.at(total, owner, self.lane_sums(block, np.array([len(p) for p in parts])))
            owner.clear()
            parts.clear()

        for k, text in enumerate(texts):
            for at in range(0, len(text), t):
                owner.append(k)
                parts.append(text[at : at + t])
                if len(parts) == self.s.lanes:
                    flush()
        if parts:
            flush()
        return total / np.maximum(1, [len(x) for x in texts])[:, None]


# ---------------------------------------------------------------------------------------------- operator


def held_out() -> F.Column:
    """Documents whose crc32(doc_id as text) leaves 1 on division by 3; a null doc_id is not held out."""
    return F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3 == 1, F.lit(False))


def training_sample(docs: DataFrame, s: Settings) -> tuple[list[str], list[bytes], list[int]]:
    """Languages, texts and labels of a bounded sample of the labelled rows, the same share of each language's rows."""
    usable = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & F.col("doc_id").isNotNull() & ~held_out())
    counts = sorted(usable.groupBy("lang").count().orderBy(F.desc("count"), "lang").limit(s.languages).collect())
    if not counts:
        return [], [], []
    langs = [r["lang"] for r in counts]
    order = F.pmod(F.xxhash64("doc_id"), F.lit(1_000_000_007))
    share = F.create_map(*[F.lit(x) for r in counts for x in (r["lang"], min(1.0, s.docs_per_language / r["count"]))])
    start = F.pmod(F.xxhash64("doc_id", F.lit(1)), F.greatest(F.length("text") - s.piece_chars, F.lit(1))) + 1
    rows = (
        usable.where(order < F.element_at(share, F.col("lang")) * 1_000_000_007)
        .select(order.alias("o"), "doc_id", "lang", F.col("text").substr(start.cast("int"), F.lit(s.piece_chars)).alias("text"))
        .orderBy("o", "doc_id")
        .limit(2 * s.docs_per_language * len(langs))
        .collect()
    )
    texts = [(langs.index(r["lang"]), x) for r in rows if (x := letters_only(r["text"]))]
    return langs, [x for _, x in texts], [k for k, _ in texts]


def identify(docs: DataFrame, settings: Settings = Settings()) -> DataFrame:
    """``(doc_id, lang_pred, score)`` for each row of ``docs(doc_id, text, lang)``.

    Trained on a sample, bounded by ``settings``, of the labelled documents that are not held out; only text is an input
    of a prediction. ``und`` with score 0 if a text is null or has no letter, or if there is nothing to learn from.
    Repeated rows come back repeated; equal scores go to the language first in the alphabet; extra columns are ignored.
    """
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", "lang")
    langs, texts, labels = training_sample(docs, settings)
    weights = train(texts, labels, len(langs), settings) if texts else None

    def make():
        reader = Reader(weights, settings) if weights else None

        def work(batch: pa.RecordBatch) -> dict:
            texts = [letters_only(t) for t in batch.column("text").to_pylist()]
            if reader is None:
                return {"doc_id": batch.column("doc_id"), "lang_pred": [UNKNOWN] * len(texts), "score": [0.0] * len(texts)}
            p = reader.documents(texts)
            best = p.argmax(axis=1)
            return {
                "doc_id": batch.column("doc_id"),
                "lang_pred": [langs[k] if t else UNKNOWN for k, t in zip(best, texts)],
                "score": [float(min(1.0, p[i, k])) if t else 0.0 for i, (k, t) in enumerate(zip(best, texts))],
            }

        return work

    return map_rows(docs.select("doc_id", "text"), "doc_id long, lang_pred string, score double", make)


def keep_known(docs: DataFrame, least: float = 0.3, settings: Settings = Settings()) -> DataFrame:
    """The rows of ``docs`` whose language is known with a pooled probability of ``least`` or more, all columns."""
    langs, texts, labels = training_sample(docs, settings)
    if not texts:
        return docs.where(F.lit(False))
    weights = train(texts, labels, len(langs), settings)
    small_batches(docs.sparkSession)

    @F.pandas_udf("boolean")
    def known(text):
        import pandas as pd

        plain = [letters_only(t) for t in text]
        p = Reader(weights, settings).documents(plain)
        return pd.Series([bool(t) and float(x.max()) >= least for t, x in zip(plain, p)], dtype=bool)

    return docs.where(known("text"))


def query(spark, sf_dir: str) -> DataFrame:
    """Predicted language of every document."""
    found = identify(table(spark, sf_dir, "documents", "doc_id", "text", "lang"))
    return found.select("doc_id", held_out().alias("held_out"), "lang_pred", "score")


def is_held_out(doc_id: int) -> bool:
    return zlib.crc32(str(doc_id).encode()) % 3 == 1
