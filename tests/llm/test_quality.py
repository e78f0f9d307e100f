import math

import numpy as np
from pyspark.sql import functions as F

from cellpyramid.llm import quality


def tail(k, n, p):
    return sum(math.comb(n, i) * p**i * (1 - p) ** (n - i) for i in range(int(k) + 1))


def test_sequences_and_shared_levels():
    assert quality.certified({"a": [0.01, 0.02, 0.9], "b": [0.03]}, 0.05) == {"a": 2, "b": 0}
    assert quality.certified({"a": [0.01, 0.02], "b": [0.03]}, 0.05) == {"a": 2, "b": 1}  # a hands its level on
    assert quality.certified({"a": [0.03, 0.001]}, 0.02) == {"a": 0} and quality.certified({}, 0.05) == {}


def test_false_certificates_stay_within_the_error():
    """Ladders whose strict cutoffs truly reject more than the risk: how often any of these is certified."""
    rng, risk, n = np.random.default_rng(4), 0.02, 600
    rates = {k: np.array([0.002, 0.01, 0.0201, 0.03]) if k % 2 else np.array([0.0201, 0.021, 0.05, 0.2]) for k in range(8)}
    cache = {k: tail(k, n, risk) for k in range(200)}
    wrong = right = 0
    for _ in range(1500):
        ladders = {}
        for k, r in rates.items():
            hits = rng.random(n)[:, None] < r  # nested: a stricter cutoff rejects what a milder one does
            ladders[k] = [cache.get(int(x), 1.0) if x <= n * risk else 1.0 for x in hits.sum(axis=0)]
        passed = quality.certified(ladders, 0.05)
        wrong += any(passed[k] and rates[k][passed[k] - 1] > risk for k in rates)
        right += any(passed[k] for k in rates)
    assert wrong <= 0.05 * 1500 and right > 1200


def test_small_languages_are_pooled_by_their_number_of_labels_alone():
    s = quality.Settings()
    need = math.ceil(math.log(s.error / (len(quality.RULES) * 2)) / math.log(1 - s.risk))
    assert quality.own_strata({"en": need, "fr": 5}, s) == ["en"] and quality.own_strata({"en": need - 1, quality.OTHER: 10**6}, s) == []


def test_the_given_labels_certify_rules(spark):
    read = lambda t, *c: spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet").select(*c)
    docs, labels = read("documents", "doc_id", "lang", "text"), read("labels", "doc_id", "quality")
    found = quality.judge(docs, labels)
    both = found.groupBy("base_failed", "kept").count().collect()
    counts = {(r["base_failed"], r["kept"]): r["count"] for r in both}
    assert counts[False, False] > 0 and (True, True) not in counts  # the certified rules reject documents of their own
    judged = found.where("not base_failed").join(labels, "doc_id")
    r = judged.agg(F.count_if(F.expr("quality = 1")).alias("good"), F.count_if(F.expr("quality = 1 and not kept")).alias("lost"), F.count_if(F.expr("quality = 0")).alias("bad"), F.count_if(F.expr("quality = 0 and not kept")).alias("caught")).first()
    assert r["lost"] <= 0.05 * r["good"] and r["caught"] > 0
