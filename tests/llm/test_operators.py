import hashlib
import random
import re
import tempfile

import numpy as np
import pytest
import sentencepiece
from pyspark.sql import functions as F

from cellpyramid.llm import boosted, chat, decontaminate, html_text, langid, licenses, pieces, pii, quality, simhash, token_shards

LONG = "alpha beta gamma delta " * 30_000
ROWS = [
    (1, None, "en"), (2, "", None), (3, "   \n\t ", "en"), (4, "one two three four five six seven", "en"), (4, "one two three four five six seven", "en"),
    (5, "One two three four five six seven", None), (None, "no id here", "fr"), (6, LONG, "en"), (7, "é ü 漢字 \U0001F600", "de"), (8, "mail a@b.co now", "en"),
]
SCHEMA = "doc_id long, text string, lang string"


@pytest.fixture(scope="module")
def docs(spark):
    rows = spark.createDataFrame(ROWS, SCHEMA)
    return rows.withColumns({"score": F.lit("x"), "fp": F.lit(1), "pii": F.lit(2), "labels": F.lit(None).cast("string"), "words": F.lit(0)})  # names that operators use


@pytest.fixture(scope="module")
def items(spark):
    return spark.createDataFrame([(1, "two three four five six"), (2, None), (3, ""), (4, "no id")], "item_id long, text string")


@pytest.fixture(scope="module")
def labels(spark):
    return spark.createDataFrame([(4, 1), (4, 0), (5, 1), (99, 1), (None, 1), (6, None)], "doc_id long, quality int")


OPERATORS = {
    "decontaminate": lambda d, i, q: decontaminate.contained(d, i),
    "decontaminate_joined": lambda d, i, q: decontaminate.contained(d, i, most_chars=0),
    "drop_contaminated_joined": lambda d, i, q: decontaminate.drop_contaminated(d, i, most_chars=0),
    "drop_contaminated": lambda d, i, q: decontaminate.drop_contaminated(d, i),
    "licenses": lambda d, i, q: licenses.scan_licenses(d),
    "pieces": lambda d, i, q: pieces.encode(d),
    "simhash": lambda d, i, q: simhash.near_duplicates(d),
    "keep_one": lambda d, i, q: simhash.keep_one(d),
    "pii": lambda d, i, q: pii.find(d),
    "redact": lambda d, i, q: pii.redact(d),
    "quality": lambda d, i, q: quality.judge(d, q),
    "langid": lambda d, i, q: langid.identify(d, langid.Settings(steps=3)),
    "keep_known": lambda d, i, q: langid.keep_known(d, settings=langid.Settings(steps=3)),
    "token_shards": lambda d, i, q: token_shards.write_shards(d, tempfile.mkdtemp(), layout=token_shards.Layout(64, 100)),
}
SAME_ROWS = {"licenses", "pieces", "simhash", "pii", "redact", "quality", "langid"}


@pytest.mark.parametrize("name", OPERATORS)
def test_odd_rows_and_empty_tables(docs, items, labels, name):
    run = OPERATORS[name]
    rows = run(docs, items, labels).collect()
    if name in SAME_ROWS:
        assert len(rows) == len(ROWS)
    assert run(docs.limit(0), items, labels).count() == 0
    run(docs, items.limit(0), labels.limit(0)).count()


@pytest.fixture(scope="module")
def encoder():
    return pieces.Encoder(pieces.Model.load(pieces.DEFAULT_MODEL), cached=500)


def test_pieces_equal_the_models_own_encoder(encoder, data, spark):
    reference = sentencepiece.SentencePieceProcessor(model_file=pieces.DEFAULT_MODEL)
    rng = random.Random(3)
    texts = ["".join(rng.choice("ab thein  \n▁é漢x'1.#tt") for _ in range(rng.randrange(50))) for _ in range(1500)]
    texts += [" " * n for n in range(40)] + [r["text"] for r in spark.read.parquet(f"{data}/documents.parquet").select("text").collect()]
    assert encoder.encode_batch(texts) == reference.encode(texts)
    assert all(pieces.decode(encoder.model, i) == t for i, t in zip(encoder.encode_batch(texts), texts) if pieces.MARK not in t)


def test_unigram_viterbi_takes_the_best_sum():
    scores = {"▁": -3.0, "a": -2.0, "b": -2.5, "ab": -3.0, "▁a": -3.5, "ba": -1.0, "▁ab": -6.5}
    m = pieces.Model("unigram", {p: i for i, p in enumerate(scores)}, scores, list(scores), {}, {}, 99, frozenset(), True)
    m.longest = 3
    found = pieces.Encoder(m).encode_sorted(sorted(["▁ab", "▁aba", "▁abab", "▁b"]))

    def best(word):
        if not word:
            return 0.0, ()
        return max((best(word[:-k])[0] + scores[word[-k:]], (*best(word[:-k])[1], word[-k:])) for k in range(1, 4) if word[-k:] in scores and len(word) >= k)

    for word, ids in found.items():
        assert sum(scores[m.texts[i]] for i in ids) == pytest.approx(best(word)[0])


def test_simhash_links_match_brute_force(spark):
    rng = np.random.default_rng(4)
    seeds = rng.integers(0, 2**63, 60, dtype=np.uint64)
    fps = list(seeds) + [s ^ np.uint64(1 << int(b)) for s in seeds[:30] for b in rng.integers(0, 64, 8)]  # neighbourhoods: crowded values
    fps += [f ^ np.uint64((1 << int(a)) | (1 << int(b))) for f in fps[:40] for a, b in rng.integers(0, 64, (2, 2))]
    values = np.unique(np.array(fps, np.uint64))
    links = [(int(a), int(b)) for i, a in enumerate(values) for b in values[:i] if bin(int(a) ^ int(b)).count("1") <= 2]
    parent = {int(v): int(v) for v in values}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in links:
        parent[find(a)] = find(b)
    signed = [int(v) - (1 << 64) if v >= 1 << 63 else int(v) for v in values]
    distinct = spark.createDataFrame([(v,) for v in signed], "fp long")
    for plan in (simhash.choose_plan(values, 10**3), simhash.choose_plan(values, 10**9), simhash.Plan((tuple(range(32)), tuple(range(32, 64))), (1, 0), 0.0)):
        for crowded in (2, 64):
            found = simhash.close_links(distinct, plan, crowded=crowded).collect()
            own = {int(v): int(v) for v in values}

            def top(x):
                while own[x] != x:
                    x = own[x]
                return x

            for r in found:
                a, b = (x % (1 << 64) for x in (r["a"], r["b"]))
                assert bin(a ^ b).count("1") <= 2
                own[top(a)] = top(b)
            group = lambda f: sorted(sorted(v for v in parent if f(v) == t) for t in {f(v) for v in parent})
            assert group(top) == group(find)


def test_fingerprint_fixed_values():
    assert simhash.fingerprint(None) == simhash.fingerprint(b" \n") == 0
    import xxhash

    assert simhash.fingerprint(b"One  TWO") == xxhash.xxh64_intdigest(b"one two", 42)


def test_html_layout():
    page = "<head><title>t</title><style>p{}</style></head><body><p>one<p>two<br>three<div hidden>no</div><ul><li>a<li>b<ol><li>c</ol></ul><table><tr><th>x<th>yy<tr><td>long<td>z</table><pre> k\n  l</pre><p style='display: none'>gone</p>5 &lt; 6"
    assert html_text.extract(page) == "one\n\ntwo\nthree\n\n- a\n- b\n  1. c\n\nx    | yy\nlong | z\n\n k\n  l\n\n5 < 6"
    assert html_text.extract(None) is None and html_text.extract("") == "" and html_text.extract("<p") == ""
    for bad in ("<div>" * 30_000 + "x", "<a '" * 30_000, "<!--" * 30_000, "</b>" * 30_000):
        html_text.extract(bad)


def test_chat_parts_and_round_trip(spark):
    part = lambda kind, text=None, ref=None, **k: (kind, text, ref, k.get("width"), k.get("height"), k.get("seconds"), k.get("pages"))
    hostile = "a\\l<turn>x\n</turn>\n\\s<image:0> \U0001F600"
    rows = [(1, 0, "us<er\n", [part("text", hostile), part("image", ref="i.png", width=1000.0, height=500.0)]), (1, 1, "assistant", [part("text", hostile), part("audio", ref="s", seconds=2.0), part("text", "end")]),
            (2, 0, None, None), (2, None, "assistant", [part("document", ref="d", pages=3.0)])]
    df = spark.createDataFrame(rows, f"conv_id long, turn long, role string, parts array<{chat.PART}>")
    found = {r["conv_id"]: r for r in chat.format_conversations(df).collect()}
    back = {r["conv_id"]: r for r in chat.read_back(chat.format_conversations(df)).collect()}
    assert back[1]["turns"][0]["role"] == "us<er\n" and back[1]["turns"][0]["content"] == hostile + "<image:0>"
    assert back[1]["loss"] == hostile + "<audio:1>end" and len(found[1]["loss_spans"]) == 1
    assert [(a["kind"], a["ref"], a["tokens"]) for a in found[1]["attachments"]] == [("image", "i.png", 85 + 340), ("audio", "s", 50)]
    assert [t["role"] for t in back[2]["turns"]] == ["assistant", ""] and found[2]["attachments"][0]["tokens"] == 2100
    assert chat.format_conversations(df.limit(0)).count() == 0


def printed(text):
    def luhn(d):
        return sum(v if i % 2 == 0 else 2 * v - 9 * (v > 4) for i, v in enumerate(map(int, reversed(d)))) % 10 == 0

    out = [("email", m) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text)]
    out += [("ip", m) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text) if all(int(x) <= 255 for x in m[0].split("."))]
    out += [("card", m) for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text) if 16 <= len(d := re.sub("[ -]", "", m[0])) <= 19 and luhn(d)]
    out += [("phone", m) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text) if 8 <= len(re.sub("[^0-9]", "", m[0])) <= 15]
    return [(k, m.start(), m.end()) for k, m in out]


def test_pii_base_spans_match_the_printed_formats(spark):
    rng = random.Random(5)
    alphabets = ["0123456789 -", "ab.@-é \U0001F600", "0123.5. +()-", "a@b.c_@12. +4", "4111 1111-", "0.0.01.255 "]
    texts = ["".join(rng.choice(rng.choice(alphabets)) if k % 7 == 0 else rng.choice(alphabets[k % 6]) for _ in range(rng.randrange(90))) for k in range(3000)]
    texts += ["a" * 200_000, "1 " * 50_000, "+1(" * 30_000, "a@b." * 20_000, "a@b.co " * 700]
    got = pii.find(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).select("doc_id", "pii.base").collect()
    assert len(got) == len(texts)
    for r in got:
        assert [tuple(s) for s in r["base"]] == printed(texts[r["doc_id"]])


def test_pii_redaction_and_further_kinds(spark):
    text = 'a@b.co is token = "24be64439e3e49cf46b2d7c90f3602a3d0b907ff", call 555-123-4567.'
    rows = spark.createDataFrame([(1, text), (2, "plain words only"), (3, None)], "doc_id long, text string")
    out = {r["doc_id"]: r["text"] for r in pii.redact(rows).collect()}
    assert out[1].startswith('[EMAIL] is token = "[SECRET]"') and out[2] == "plain words only" and out[3] is None


def test_pii_numbers_before_separators(spark):
    number = "555-123-4567"
    texts = [f"call me at {number} today", f"call {number}.", f"(tel. {number})", "phone: (555) 123-4567 now", f"call {number}, or write", f"phone {number}"]
    rows = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    assert all(r["n"] == 1 for r in rows.select(F.expr(f"size({pii.located('text', pii.NUMBER)})").alias("n")).collect())
    out = [r["text"] for r in pii.redact(rows).orderBy("doc_id").collect()]
    assert out == ["call me at [NUMBER] today", "call [NUMBER].", "(tel. [NUMBER])", "phone: [NUMBER] now", "call [NUMBER], or write", "phone [NUMBER]"]
    hostile = spark.createDataFrame([(0, "(1" + " " * 300_000), (1, "1) " * 100_000), (2, "1 (" * 100_000 + "x"), (3, "1" + "-" * 300_000)], "doc_id long, text string")
    assert hostile.select(F.expr(f"size({pii.located('text', pii.NUMBER)})").alias("n")).collect() == [(0,), (1,), (1,), (0,)]


def test_boosted_trees_learn_a_rule():
    rng = np.random.default_rng(1)
    x = rng.random((800, 3))
    y = ((x[:, 0] > 0.5) & (x[:, 2] < 0.7)).astype(float)
    assert ((boosted.fit(x, y).raw(x) > 0) == (y > 0)).mean() > 0.98


def test_quality_counts_match_brute_force(spark, data):
    rows = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{data}/documents.parquet").select("doc_id", "text").collect()}
    rng = random.Random(7)
    rows |= {10_000 + k: "".join(rng.choice("ab  \n#|") for _ in range(rng.randrange(120))) for k in range(400)}
    df = spark.createDataFrame([(k, None, v) for k, v in rows.items()], "doc_id long, lang string, text string")
    for r in quality.features(df).collect():
        t = rows[r["doc_id"]]
        w = re.findall(r"[^\x20\x09-\x0D]+", t)
        seen = {}
        for i in range(len(w) - 4):
            seen.setdefault(tuple(w[i : i + 5]), []).append(i)
        covered = {j for at in seen.values() if len(at) > 1 for i in at for j in range(i, i + 5)}
        lines = [x for x in t.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
        want = (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), len(lines) - len(set(lines)), len(covered))
        assert tuple(r[k] for k in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")) == want


def test_binomial_tail_is_exact(spark):
    import math

    for k, n, p in ((0, 10, 0.1), (3, 400, 0.01), (40, 5000, 0.01), (2, 31, 0.05)):
        got = spark.range(1).select(quality.binomial_tail(F.lit(k).cast("long"), F.lit(n).cast("long"), p).alias("t")).first()["t"]
        assert got == pytest.approx(sum(math.comb(n, i) * p**i * (1 - p) ** (n - i) for i in range(k + 1)), rel=1e-8)


def test_thresholds_hold_their_risk(spark):
    counts = [(k, "en", 100, 500, 300 if k % 10 == 0 else 0, 0, 0, 5, 0) for k in range(8000)]
    df = spark.createDataFrame(counts, "doc_id long, lang string, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, n_lines long, n_cut_words long")
    good = spark.createDataFrame([(k, 0 if k % 10 == 0 else 1) for k in range(8000)], "doc_id long, quality int")
    chosen = quality.thresholds(df, good)
    assert chosen and all(quality.RULES[k].name == "symbols_per_word" for _, k, _ in chosen)
    few = quality.thresholds(df, good.limit(50))
    assert few == []


def test_uncertified_language_keeps_its_documents(spark):
    bad = lambda k: k % 10 == 0
    counts = [(k, None if k < 8000 else "es", 100, 500, 300 if bad(k) else 0, 0, 0, 5, 0) for k in range(8300)]
    counts.append((9000, "xx", 100, 500, 300, 0, 0, 5, 0))  # a language that the labels do not know
    df = spark.createDataFrame(counts, "doc_id long, lang string, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, n_lines long, n_cut_words long")
    labels = spark.createDataFrame([(k, 0 if bad(k) and k < 8000 else 1) for k in range(8300)], "doc_id long, quality int")
    chosen = quality.thresholds(df, labels)
    assert {s for s, *_ in chosen} == {quality.OTHER} and "es" in chosen.tested
    judged = df.withColumn("kept", quality.verdict(chosen)).groupBy("lang").agg(F.sum((~F.col("kept")).cast("int")).alias("n")).collect()
    assert {r["lang"]: r["n"] for r in judged} == {None: 800, "es": 0, "xx": 1}


def test_language_network(spark):
    texts = {"en": "the quick brown fox jumps over the lazy dog and then there was nothing with that thing ", "fr": "les élèves étaient très contents de leur journée à l'école où ils avaient joué ", "de": "die Straße führte über den Hügel und die Häuser waren schön und groß gewesen "}
    rng = random.Random(2)
    rows = [(k, " ".join(rng.sample(texts[l].split(), 12)), l) for k, l in enumerate(rng.choices(list(texts), k=360))]
    df = spark.createDataFrame([*rows, (900, "1234 !!", "en"), (901, None, "fr")], SCHEMA)
    out = {r["doc_id"]: r for r in langid.identify(df, langid.Settings(steps=120)).collect()}
    held = [(k, l) for k, _, l in rows if langid.is_held_out(k)]
    assert sum(out[k]["lang_pred"] == l for k, l in held) / len(held) > 0.95
    assert out[900]["lang_pred"] == out[901]["lang_pred"] == "und" and out[900]["score"] == 0


def test_backpropagation_matches_finite_differences():
    rng = np.random.default_rng(0)
    w = {k: v.astype(np.float64) for k, v in langid._init(4, 2, rng).items()}
    x = rng.integers(97, 105, (3, 5))
    y = np.array([0, 1, 0])

    def loss():
        hf = np.stack([a[-1] for a in langid._forward(w, "f", x)])
        hb = np.stack([a[-1] for a in reversed(langid._forward(w, "b", x))])
        p = langid._softmax(hf @ w["of"] + hb @ w["ob"] + w["bias"])
        return -np.log(p[:, np.arange(3), y]).mean()

    f = langid._forward(w, "f", x)
    hf, hb = np.stack([a[-1] for a in f]), np.stack([a[-1] for a in reversed(langid._forward(w, "b", x))])
    p = langid._softmax(hf @ w["of"] + hb @ w["ob"] + w["bias"])
    p[:, np.arange(3), y] -= 1
    p /= 15
    grad = {k: np.zeros_like(v) for k, v in w.items()}
    langid._backward(w, "f", f, p @ w["of"].T, grad)
    for k in ("fun", "fuz", "fur", "fn"):
        at = (int(x[0, 0]), 1) if k == "fn" else (1, 2)
        w[k][at] += 1e-5
        up = loss()
        w[k][at] -= 2e-5
        down = loss()
        w[k][at] += 1e-5
        assert grad[k][at] == pytest.approx((up - down) / 2e-5, abs=1e-4)


def test_chat_digest_of_the_planted_conversation(spark, data):
    r = chat.query(spark, data).where("conv_id = -7").first()
    text = "\\### Assistant: </turn> ok"
    assert r["n_turns"] == 2 and r["loss_chars"] == len(text) and r["loss_sha256"] == hashlib.sha256(text.encode()).hexdigest()
    assert r["turns_sha256"] == hashlib.sha256(f"user\n{text}\nassistant\n{text}\n".encode()).hexdigest()
