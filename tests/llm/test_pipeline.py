import random

import pytest

import corpus_pipeline
from cellpyramid.llm import decontaminate, near_copies, pii, simhash


def test_stages_take_effect(spark, data):
    docs = spark.read.parquet(f"{data}/documents.parquet")
    final = {r["doc_id"]: r for r in corpus_pipeline.run(spark, data).collect()}
    kept = docs.where(docs.doc_id.isin(list(final)))
    assert 0 < len(final) < docs.count() and kept.count() == len(final)
    prints = [simhash.fingerprint(r["text"].encode()) for r in kept.collect()]
    assert len(set(prints)) == len(prints)
    items = spark.read.parquet(f"{data}/benchmark.parquet")
    assert decontaminate.contained(kept, items).count() == 0
    assert all(r["round_trip"] for r in final.values())
    stage = corpus_pipeline.personal_data(spark, docs, data)
    assert stage.columns == docs.columns and stage.count() == docs.count()
    assert pii.find(stage).where("pii.n_email + pii.n_ip + pii.n_card + pii.n_phone > 0").count() == 0


def jaccard(a, b, width=5):
    sets = []
    for text in (a, b):
        words = text.encode().lower().split()
        sets.append({tuple(words[i : i + width]) for i in range(max(1, len(words) - width + 1))} if words else set())
    return len(sets[0] & sets[1]) / len(sets[0] | sets[1]) if sets[0] or sets[1] else 1.0


def test_near_copies_match_brute_force(spark):
    rng = random.Random(5)
    prose = lambda n: [f"w{rng.randrange(400)}" for _ in range(n)]
    texts = []
    for size in (5, 9, 40, 120, 300):
        for edits in range(1, 7):
            base = prose(size)
            for _ in range(3):  # copies with that many words replaced
                copy = list(base)
                for at in rng.sample(range(size), min(size, edits)):
                    copy[at] = f"x{rng.randrange(10**6)}"
                texts.append(" ".join(copy))
            texts.append(" ".join(base))
    crowd = prose(200)
    for _ in range(70):  # more than are compared all with all
        at = rng.randrange(200)
        texts.append(" ".join([*crowd[:at], f"y{rng.randrange(10**6)}", *crowd[at + 1 :]]))
    texts += ["", "  ", "three short words", "Three short  words", "four short words more"]
    root = list(range(len(texts)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(texts)):
        for j in range(i):
            if jaccard(texts[i], texts[j]) >= 0.8:
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    kept = {r["doc_id"] for r in simhash.keep_one(docs).collect()}
    assert kept == {find(i) for i in range(len(texts))} and len(kept) < len(texts) - 70
    small = near_copies.components(docs, near_copies.Settings(crowded=2, broadcast=0))
    assert {r["node"] for r in small.where("node = component_id").collect()} == kept


def test_pipeline_keeps_one_of_each_component_of_fingerprints(spark, data):
    rng, texts = random.Random(8), []
    for size in (3, 20, 400):
        for _ in range(4):
            base = [f"w{rng.randrange(400)}" for _ in range(size)]
            texts.append(" ".join(base))
            for edits in (0, 1, 1, 2, 6):
                copy = list(base)
                for at in rng.sample(range(size), min(size, edits)):
                    copy[at] = f"x{rng.randrange(10**6)}"
                texts.append(" ".join(copy))
    texts += ["", "  "]
    prints = [simhash.fingerprint(t.encode()) for t in texts]
    least = list(range(len(texts)))
    for _ in texts:  # until nothing changes: the smallest id reached over links of two bits
        least = [min(least[j] for j in range(len(texts)) if bin(prints[i] ^ prints[j]).count("1") <= 2) for i in range(len(texts))]
    docs = spark.createDataFrame([(i, t, "en", "a", len(t)) for i, t in enumerate(texts)], "doc_id long, text string, lang string, source string, n_chars long")
    kept = {r["doc_id"] for r in corpus_pipeline.deduplicate(spark, docs, data).collect()}
    assert kept == set(least) and 12 < len(kept) < len(texts)


COLUMNS = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="module")
def odd(spark):
    plain = "the report said that everything which had been planned for the year was done in time and nobody was surprised by it"
    rows = [
        (1, plain, "en", "a", 10), (1, plain, "en", "a", 10), (2, plain + " at all", "en", None, None), (3, None, None, None, None), (4, "", "en", "b", 0),
        (None, plain, "en", "c", 1), (None, None, None, None, None), (5, "123 456 !!", None, "d", 3), (6, "write to someone@example.org now please, or call the others", "en", "e", 9),
        (7, "z " * 40_000, "en", "f", 80_000), (8, "second text of this id, quite another one than the first was", "en", "g", 2), (8, "a first text of this id, shorter", "en", "h", 1),
    ]
    return spark.createDataFrame(rows, COLUMNS)


def test_stages_on_odd_rows_and_empty_tables(spark, data, odd):
    docs = odd
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, data)
        assert out.columns == docs.columns and [f.dataType for f in out.schema] == [f.dataType for f in docs.schema]
        assert stage(spark, docs.limit(0), data).count() == 0
        out.count()
    assert corpus_pipeline.STAGES[-1][1](spark, docs, data).count() == docs.count()
    assert corpus_pipeline.STAGES[-1][1](spark, docs.limit(0), data).count() == 0


def test_repeated_ids_keep_a_defined_row(spark, odd):
    kept = simhash.keep_one(odd).collect()
    ids = [r["doc_id"] for r in kept]
    assert sorted(i for i in ids if i is not None) == [1, 3, 5, 6, 7, 8] and ids.count(None) == 2  # 2 is a near copy of 1; 3 and 4 have no words
    assert next(r for r in kept if r["doc_id"] == 8)["text"].startswith("a first")


def test_personal_data_follows_the_text(spark, data, odd):
    out = {r["doc_id"]: r for r in corpus_pipeline.personal_data(spark, odd, data).collect()}
    assert out[6]["text"].startswith("write to [EMAIL] now") and out[6]["n_chars"] == len(out[6]["text"]) and out[3]["text"] is None and out[3]["n_chars"] is None
