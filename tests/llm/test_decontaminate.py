import random

import duckdb
import pytest

from cellpyramid.llm import decontaminate, queries
from cellpyramid.llm.common import plain_words


@pytest.fixture(scope="module")
def case():
    rng = random.Random(2)
    words = [f"w{k}" for k in range(400)]
    items = [(k, " ".join(rng.choices(words, k=n))) for k, n in enumerate([1, 2, 3, 4, 5, 6, 9, 17, 30, 40, 66, 130, 260] * 4)]
    items += [(0, "short test item"), (70, "short test item")]  # an id twice, a text twice
    texts = ["before it a short test item stands", "short test", "a short, test item", "w1"]
    for k in range(160):
        body = rng.choices(words, k=rng.randrange(0, 900))
        own = items[rng.randrange(len(items))][1].split()
        if k % 2:
            own = [w if rng.random() > 0.02 else "changed" for w in own]
        at = rng.randrange(len(body) + 1)
        texts.append(" ".join(body[:at] + own + body[at:]))
    return items, texts


def contained(item, text):
    """Distinct shingles of an item that a text has, and all of them."""
    a, b = plain_words(item.encode()), plain_words(text.encode())
    width = min(5, len(a))
    sets = [{tuple(w[i : i + width]) for i in range(len(w) - width + 1)} for w in (a, b)]
    return len(sets[0] & sets[1]), len(sets[0])


def wanted(items, texts):
    return sorted((d, i, *n) for d, t in enumerate(texts) for i, x in items for n in [contained(x, t)] if n[0] >= 0.8 * n[1])


def test_index_matches_brute_force(case):
    items, texts = case
    index = decontaminate.Index(items)
    found = sorted((d, *m) for d, t in enumerate(texts) for m in index.matches(plain_words(t.encode()), 0.8))
    assert found == wanted(items, texts) and any(m[1] == 70 for m in found)


def test_index_join_and_sql_agree(case, spark):
    items, texts = case
    docs = spark.createDataFrame([*enumerate(texts), (0, texts[0]), (900, None), (None, texts[0])], "doc_id long, text string")
    bench = spark.createDataFrame([*items, (None, "w1 w2"), (80, None), (81, " ,")], "item_id long, text string")
    rows = lambda df: sorted(map(tuple, df.select("doc_id", "item_id", "shared", "item_shingles").collect()), key=repr)
    sent = rows(decontaminate.contained(docs, bench))
    assert sorted(r for r in sent if r[0] is not None) == sorted(wanted(items, texts) + [r for r in wanted(items, texts) if r[0] == 0])
    assert rows(decontaminate.contained(docs, bench, most_chars=100)) == sent
    con = duckdb.connect()
    con.register("documents", docs.toPandas())
    con.register("benchmark", bench.toPandas())
    found = con.execute(f"SELECT doc_id, item_id, shared, item_shingles FROM ({queries.ORACLE_SQL['op1_decontamination']})").fetchall()
    assert sorted(found, key=repr) == sent
    bad = {r[0] for r in sent}
    for most in (10**7, 100):
        kept = [r["doc_id"] for r in decontaminate.drop_contaminated(docs, bench, most_chars=most).collect()]
        assert sorted(kept) == sorted([*(k for k in range(len(texts)) if k not in bad), 900])
