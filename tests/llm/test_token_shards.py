import os
import random
import zlib

import numpy as np
import pytest
import xxhash

from cellpyramid.llm import token_shards
from cellpyramid.llm.common import shared_folder


@pytest.fixture(scope="module")
def words(spark):
    return token_shards.content(spark, token_shards.DEFAULT_VOCABULARY)


def test_permutation_is_a_bijection():
    for n in (1, 2, 3, 100, 4097):
        p = token_shards.Permutation(n, "k")
        s = p.slots(np.arange(n))
        assert sorted(s) == list(range(n)) and (p.numbers(s) == np.arange(n)).all()


def test_words_give_the_ids_of_whole_texts(words):
    for width in (2, 4):
        t = token_shards.Tokeniser(words, width)
        rng = random.Random(1)
        for _ in range(2000):
            x = "".join(rng.choice("ab \n\t é'1.s 　") for _ in range(rng.randrange(30)))
            assert t.encode(x) == t.encoding.encode_ordinary(x)


def stream(rows, t):
    """Brute force: all ids, in the order of document ids and then of the tokens' hashes."""
    made = [(d is not None, d or 0, (p := t.packed(x) + np.array([t.end], t.kind).tobytes(), xxhash.xxh3_64_intdigest(p) >> 1)) for d, x in rows if x is not None]
    made = sorted(made, key=lambda r: (r[0], r[1], r[2][1]))
    return np.frombuffer(b"".join(r[2][0] for r in made), t.kind)


def content_of(folder):
    return {n: zlib.crc32(open(f"{folder}/{n}", "rb").read()) for n in sorted(os.listdir(folder)) if n.startswith("shard-")}


@pytest.mark.parametrize("width", [2, 4])
def test_shards_hold_the_stream_whatever_the_files_and_batches(spark, data, tmp_path, words, width):
    rows = [(r["doc_id"], r["text"]) for r in spark.read.parquet(f"{data}/documents.parquet").select("doc_id", "text").collect()]
    rows += [rows[0], rows[0], (rows[1][0], "another text of this id"), (None, "no id"), (77_777, None), (88_888, "")]
    layout = token_shards.Layout(64, 500, width=width)
    t = token_shards.Tokeniser(words, width)
    whole = stream(rows, t)
    size = -(-len(whole) // 64)
    padded = np.concatenate([whole, np.zeros(size * 64 - len(whole), whole.dtype)]).reshape(size, 64)
    want = padded[token_shards.Permutation(size, layout.key).numbers(np.arange(size))]
    held, before = {}, spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    monkey = token_shards.Layout.for_vocabulary
    token_shards.Layout.for_vocabulary = lambda self, ids: self if width == 4 else monkey(self, ids)
    try:
        for batch, files in ((50, 1), (1000, 7)):
            spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(batch))
            random.Random(files).shuffle(rows)
            docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(files)
            folder = str(tmp_path / f"shards{files}")
            listing = token_shards.write_shards(docs, folder, layout=layout).collect()
            got = token_shards.read_slots(folder, 0, size + 5, layout)
            assert got.shape == (size, 64) and (got == want).all()
            assert (token_shards.read_slots(folder, 490, 30, layout) == want[490:520]).all()
            assert sorted(r["slot"] for r in listing) == list(range(size)) and sum(r["n_tokens"] for r in listing) == len(whole)
            for r in listing:
                assert r["crc32"] == zlib.crc32(want[r["slot"]].tobytes()) and r["shard"] == r["slot"] // 500 and r["byte_offset"] == r["slot"] % 500 * 64 * width
            held[files] = content_of(folder), sorted((r["slot"], r["doc_id"], r["seq_no"]) for r in listing if r["doc_id"] not in (None, rows[0][0]))
            assert not [n for n in os.listdir(folder) if n.startswith(".") and not n.endswith(".crc")]
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", before)
        token_shards.Layout.for_vocabulary = monkey
    assert held[1][0] == held[7][0]
    assert not [n for n in os.listdir(shared_folder(spark).removeprefix("file://")) if n.startswith("tokens-")]  # nothing is left behind


def test_wide_vocabularies_take_four_bytes():
    layout = token_shards.Layout()
    assert [layout.for_vocabulary(n).stride for n in (50_000, 65_535, 65_536, 200_000)] == [1024, 1024, 2048, 2048]


def test_a_text_is_encoded_in_one_call():
    """Rare words used to cost a call each."""
    with open(token_shards.DEFAULT_VOCABULARY, "rb") as f:
        content = f.read()
    text, calls = "a few   words, x9q zz1 \n\t of which \u00e9t\u00e9 many are rare" * 3, []
    for width in (2, 4):
        tokeniser = token_shards.Tokeniser(content, width)
        inner = tokeniser.encoding
        want = inner.encode_ordinary(text)

        class Counted:
            def encode_ordinary(self, t):
                calls.append(t)
                return inner.encode_ordinary(t)

        tokeniser.encoding = Counted()
        assert np.frombuffer(tokeniser.packed(text), f"<u{width}").tolist() == want and tokeniser.packed("") == b""
    assert calls == [text, "", text, ""]
