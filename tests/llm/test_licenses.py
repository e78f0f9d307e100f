import os
import random

import duckdb
import pytest

from cellpyramid.llm import licenses
from cellpyramid.llm.common import plain_words


@pytest.fixture(scope="module")
def phrases():
    return licenses.automaton()


def test_licence_expressions(phrases):
    assert licenses.parse("MIT OR (Apache-2.0 AND GPL-2.0-only WITH Classpath-exception-2.0)") == ["MIT", "Apache-2.0", "GPL-2.0-only", "Classpath-exception-2.0", "with", "and", "or"]
    assert licenses.evaluate(licenses.parse("MIT AND GPL-3.0-or-later")) == (frozenset({"mit", "gpl"}), 0.5)
    assert licenses.evaluate(licenses.parse("proprietary OR BSD-3-Clause"))[1] == 1.0
    assert [licenses.parse(x) for x in ("", "MIT AND", "(MIT", "MIT)", "MIT MIT", "AND")] == [None] * 6
    r = licenses.scan(b"// SPDX-License-Identifier: GPL-2.0-only WITH x\nMIT License, the mit LICENSE; apache-license general public license", phrases)
    assert (r["n_base"], r["base_labels"], r["labels"]) == (4, "apache,gpl,mit", "apache,gpl,mit") and (r["first_word"], r["last_word"]) == (9, 16) and 0 <= r["score"] <= 1


def test_identifiers_are_matched_whole():
    for name, label, free in (("CC-BY-4.0", "cc-by", 1.0), ("CC-BY-NC-4.0", "cc-by-nc", 0.0), ("CC-BY-NC-ND-3.0", "cc-by-nc-nd", 0.0), ("CC-BY-SA-4.0", "cc-by-sa", 0.5), ("GPL-2.0+", "gpl", 0.5), ("LGPL-2.1-or-later", "lgpl", 0.5), ("LicenseRef-own", "licenseref-own", 0.0)):
        assert licenses.evaluate(licenses.parse(name)) == (frozenset([label]), free)
    assert licenses.parse("MITX") is None and licenses.parse("GPL-9.0") is None


def test_longest_valid_prefix_counts(phrases):
    cases = {
        "MIT and some prose": "MIT", "MIT/Apache-2.0": "MIT/Apache-2.0", "(MIT OR Apache-2.0) AND nothing": "(MIT OR Apache-2.0)", "(MIT OR Apache-2.0": "",
        "(MIT) WITH LLVM-exception": "(MIT)", "GPL-2.0-only WITH Apache-2.0": "GPL-2.0-only", "Apache-2.0 WITH LLVM-exception OR MIT.": "Apache-2.0 WITH LLVM-exception", "some MIT": "",
    }
    for given, kept in cases.items():
        assert licenses.read(given)[1] == kept, given
    r = licenses.scan(b"SPDX-License-Identifier: MIT and some prose", phrases)
    assert r["labels"] == "mit" and r["expressions"] == ["MIT"] and r["free_use"] == 1.0


def descend(tokens):
    """A second parser, by recursive descent: nested tuples of a whole expression, or None."""
    at = 0

    def peek():
        return tokens[at].lower() if at < len(tokens) else ""

    def atom():
        nonlocal at
        if peek() == "(":
            at += 1
            inner = either()
            if inner is None or peek() != ")":
                return None
            at += 1
            return inner
        if not peek() or not licenses.known(tokens[at]):
            return None
        out = tokens[at]
        at += 1
        if peek() == "with":
            if at + 1 >= len(tokens) or tokens[at + 1].lower() not in licenses.EXCEPTIONS:
                return None
            out = ("with", out, tokens[at + 1])
            at += 2
        return out

    def both():
        nonlocal at
        out = atom()
        while out is not None and peek() == "and":
            at += 1
            right = atom()
            out = None if right is None else ("and", out, right)
        return out

    def either():
        nonlocal at
        out = both()
        while out is not None and peek() == "or":
            at += 1
            right = both()
            out = None if right is None else ("or", out, right)
        return out

    tree = either()
    return tree if at == len(tokens) else None


def value(tree):
    if isinstance(tree, tuple):
        if tree[0] == "with":
            names, free = value(tree[1])
            return names, max(free, 0.75) if free else free
        (a, fa), (b, fb) = value(tree[1]), value(tree[2])
        return a | b, (max if tree[0] == "or" else min)(fa, fb)
    return licenses.evaluate([tree])


def test_random_expressions_match_a_second_parser():
    rng = random.Random(3)
    words = ["MIT", "GPL-2.0-only", "CC-BY-NC-4.0", "LicenseRef-x", "Classpath-exception-2.0", "and", "or", "with", "(", ")", "prose"]
    good = 0
    for _ in range(20_000):
        tokens = [rng.choice(words) for _ in range(rng.randrange(1, 9))]
        want = next((k for k in range(len(tokens), 0, -1) if descend(tokens[:k]) is not None), 0)
        postfix, kept = licenses.read(" ".join(tokens))
        assert kept.split() == tokens[:want], tokens
        if want:
            good += 1
            assert licenses.evaluate(postfix) == value(descend(tokens[:want]))
    assert good > 2000


def places(words, phrase):
    p = phrase.split()
    return [i for i in range(len(words) - len(p) + 1) if words[i : i + len(p)] == p]


def brute(text):
    """Labels and places by comparing words at every place."""
    words = [w.decode("utf-8", "replace") for w in plain_words(text)]
    base = sorted((i, v) for p, v in licenses.BASE.items() for i in places(words, p))
    more = [(i, i + len(p.split()), v) for p, v in licenses.NOTICES.items() for i in places(words, p)]
    for lead in licenses.LEADS:
        for i in places(words, lead):
            at = i + len(lead.split())
            if name := licenses.named_after(words, at):
                more.append((i, at, name))
    outer = [m for m in more if not any(o[0] <= m[0] and m[1] <= o[1] and o[1] - o[0] > m[1] - m[0] for o in more)]
    return len(words), [i for i, _ in base], {v for _, v in base}, {v for *_, v in outer} | {v for _, v in base}


def test_query_matches_brute_force(spark, phrases):
    data = "/root/testdata/sf0.01"
    texts = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{data}/documents.parquet").select("doc_id", "text").collect()}
    rows = {r["doc_id"]: r for r in licenses.query(spark, data).collect()}
    assert rows.keys() == texts.keys() and any("cc-by-nc" in r["labels"].split(",") for r in rows.values()) and not any("cc-by" in r["labels"].split(",") for r in rows.values())

    def same(r, text):
        n, at, base, labels = brute(text)
        assert (r["n_words"], r["n_base"], r["first_word"], r["last_word"]) == (n, len(at), at[0] if at else None, at[-1] if at else None)
        assert r["base_labels"] == ",".join(sorted(base)) and r["labels"] == ",".join(sorted(labels)) and 0 <= r["score"] <= 1

    for k, t in texts.items():
        same(rows[k], (t or "").encode())
    rng = random.Random(4)
    bits = [*licenses.BASE, *list(licenses.NOTICES)[:12], *licenses.LEADS, "the", "MIT", "cc by nc 4.0", "apache 2.0", "gpl", "license", "public", "general", "x,"]
    for _ in range(1500):
        text = " ".join(rng.choice(bits) for _ in range(rng.randrange(14))).encode()
        same(licenses.scan(text, phrases), text)


def test_base_columns_match_sql(spark):
    data = "/root/testdata/sf0.01"
    word = r"regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"
    phrases = " UNION ALL ".join(f"SELECT {p.split()} AS p, '{v}' AS label" for p, v in licenses.BASE.items())
    sql = (
        f"WITH d AS (SELECT doc_id, {word} AS w FROM '{data}/documents.parquet{'/*' if os.path.isdir(data + '/documents.parquet') else ''}'), p AS ({phrases}), "
        "h AS (SELECT doc_id, label, unnest(list_filter(range(0, len(w)), lambda i: w[i + 1:i + len(p)] = p)) AS place FROM d, p) "
        "SELECT d.doc_id, any_value(len(w)), count(place), min(place), max(place), coalesce(string_agg(DISTINCT label, ',' ORDER BY label), '') FROM d LEFT JOIN h USING (doc_id) GROUP BY d.doc_id"
    )
    want = sorted(duckdb.sql(sql).fetchall())
    got = sorted((r["doc_id"], r["n_words"], r["n_base"], r["first_word"], r["last_word"], r["base_labels"]) for r in licenses.query(spark, data).collect())
    assert got == want
