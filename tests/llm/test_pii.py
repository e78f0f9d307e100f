import hashlib
import random
import re
import time

import numpy as np
import pytest
from pyspark.sql import functions as F

from cellpyramid.llm import boosted, pii
from test_operators import printed


@pytest.fixture(scope="module")
def own():
    return pii.detector()


def everything(own):
    """The detector with its threshold at zero: all proposals that are clear of base spans."""
    return pii.Detector(own.model, 0.0)


def greedy(text, own):
    """Brute force: proposals with their scores, the best first, each unless it overlaps one that is taken."""
    base = printed(text)
    meets = lambda a, b: a[0] < b[1] and b[0] < a[1]
    made = []
    for g, pattern in enumerate((pii.SECRET, pii.NUMBER, pii.SPELLED)):
        matches = list(re.finditer(pattern, text))
        for k, m in enumerate(matches):
            if g == 0 and not (re.search("[0-9]", m[0]) and re.search("[A-Za-z]", m[0])):
                continue
            inside = lambda a, b: m.start() <= a and b <= m.end()
            if any(meets((a, b), m.span()) and not (g == 0 and kind == "card" and inside(a, b)) for kind, a, b in base):
                continue
            since = matches[k - 1].start() if k else 0
            until = matches[k + 1].start() if k + 1 < len(matches) else len(text)
            before = text[max(since, m.start() - pii.CONTEXT) : m.start()]
            after = text[m.end() : min(until, m.end() + pii.CONTEXT)]
            score = 1 / (1 + np.exp(-own.model.raw(np.array([pii.describe(g, m[0], before, after)]))[0]))
            made.append((-score, m.start(), g, m.end()))
    taken = []
    for score, start, g, end in sorted((round(s, 9), a, g, b) for s, a, g, b in made):
        if -score >= own.threshold and not any(meets((start, end), t[1:]) for t in taken):
            taken.append((g, start, end))
    return base + [(pii.MORE_KINDS[g], a, b) for g, a, b in sorted(taken)]


def test_spans_match_brute_force(spark, own):
    rng = random.Random(6)
    bits = ["12345678901234567890", "a1", " ", "/", "b2c3d4e5f6a7b8c9d0e1f2", "(555) 123-4567", "x (at) y (dot) org", "4111111111111111", "+49 170 1234567", "key=", "call ", "é", "\n", "user@host.org"]
    texts = ["".join(rng.choice(bits) for _ in range(rng.randrange(25))) for _ in range(400)]
    texts.append("a/" + "1" * 20 + " " + " ".join("2" * 20 + "/b/" + "3" * 20 for _ in range(30)))  # a chain of overlaps
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for detector in (own, everything(own)):
        for r in pii.find(df, detector).select("doc_id", "pii.spans").collect():
            assert [tuple(s) for s in r["spans"]] == greedy(texts[r["doc_id"]], detector), texts[r["doc_id"]]


def test_very_many_spans_in_one_text(spark, own):
    rng = random.Random(1)
    text = " ".join(f"token={rng.getrandbits(160):040x}" for _ in range(12_000))
    df = spark.createDataFrame([(1, text)], "doc_id long, text string")
    few = spark.createDataFrame([(1, "word")], "doc_id long, text string")
    took = []
    for rows in (few, df):
        began = time.time()
        n = pii.find(rows, own).select(F.size("pii.spans").alias("n")).first()["n"]
        took.append(time.time() - began)
    assert n >= 0.99 * 12_000 and took[1] - took[0] < 20
    out = pii.redact(df, own).first()["text"]
    assert len(re.findall("[0-9a-f]{40}", out)) <= 0.01 * 12_000 and out.count("[SECRET]") >= 0.99 * 12_000


def test_redaction_matches_brute_force(spark, own):
    rng = random.Random(9)
    bits = ["1.2.3.4", "+1 555.1.22.33", " ", "a@b.co", "4111 1111 1111 1111", "word", "+4111111111111111", "é", "token=0a1b2c3d4e5f60718293a4b5c6d7e8f9"]
    texts = ["".join(rng.choice(bits) for _ in range(rng.randrange(60))) for _ in range(150)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    spans = {r["doc_id"]: [tuple(s) for s in r["spans"]] for r in pii.find(df, own).select("doc_id", "pii.spans").collect()}
    for r in pii.redact(df, own).collect():
        text, out, end, at = texts[r["doc_id"]], "", 0, None
        for kind, a, b in sorted(spans[r["doc_id"]], key=lambda s: (s[1], -s[2], s[0])):
            if at is None or a >= end:
                out += text[end:a] + f"[{kind.upper()}]"
                at, end = kind, b
            end = max(end, b)
        assert r["text"] == out + text[end:]


def test_query_columns(spark):
    data = "/root/testdata/sf0.01"
    texts = {r["doc_id"]: r["text"] or "" for r in spark.read.parquet(f"{data}/documents.parquet").select("doc_id", "text").collect()}
    rows = pii.query(spark, data).collect()
    assert len(rows) == len(texts)
    for r in rows:
        base = [f"{k}:{a}:{b}" for k, a, b in printed(texts[r["doc_id"]])]
        assert r["base_sha256"] == hashlib.sha256(",".join(base).encode()).hexdigest()
        assert (r["spans"].split(",") if r["spans"] else [])[: len(base)] == base
        assert [r[f"n_{k}"] for k in pii.BASE_KINDS] == [sum(x.startswith(k + ":") for x in base) for k in pii.BASE_KINDS]
    found = {(r["doc_id"], x) for r in rows for x in r["spans"].split(",")}
    planted = [(d, f"secret:{m.start(1)}:{m.end(1)}") for d, t in texts.items() for m in re.finditer('token = "([0-9a-f]{40})"', t)]
    assert planted and sum(p in found for p in planted) >= 0.98 * len(planted)


def test_detector_learns_from_documents(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    small = pii.Settings(sample=900, proposals=6)
    drawn = pii.sampled(docs, small)
    assert 0 < len(drawn) <= 6 and pii.sampled(docs.limit(0), small) == []
    a, b = pii.fitted(drawn, small), pii.fitted(drawn, small)
    assert a == b and 0 < a.threshold < 1
    secret = pii.describe(0, "24be64439e3e49cf46b2d7c90f3602a3d0b907ff", 'token = "', '" the')
    plain = pii.describe(0, "section-heading-of-nothing-2", "in chapter ", ", which")
    p = 1 / (1 + np.exp(-a.model.raw(np.array([secret, plain]))))
    assert p[0] >= a.threshold > p[1]


def test_tree_text_equals_the_model(spark):
    rng = np.random.default_rng(3)
    x = rng.random((300, 2))
    model = boosted.fit(x, (x[:, 0] > x[:, 1]).astype(float))
    df = spark.createDataFrame([tuple(map(float, r)) for r in x], "a double, b double")
    got = [r["p"] for r in df.selectExpr(f"{model.score_text(['a', 'b'])} AS p").collect()]
    assert got == pytest.approx((1 / (1 + np.exp(-model.raw(x)))).tolist())
