"""Licence scans: one Aho-Corasick pass finds identifier tags and notice phrases; a shunting-yard parser reads expressions.

Three kinds of evidence are found in the words of a text: phrases that name a licence by themselves; leads such as
"licensed under", after which the longest known name is read; and tags, after which the line holds a licence expression. Of
such a line the longest valid prefix counts, so prose behind an expression does no harm. Identifiers are matched whole, by a
table that is built from names, versions and endings.
"""

from __future__ import annotations

import re
from dataclasses import dataclass
from functools import cache

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import map_rows, plain_words, raw, table

# The phrases whose places are counted, and their labels.
BASE = {"mit license": "mit", "apache license": "apache", "general public license": "gpl"}

# Further phrases that name a licence, in words, and the labels that they give.
NOTICES = {
    "permission is hereby granted free of charge to any person obtaining a copy": "mit",
    "apache software license": "apache",
    "apache org licenses license 2 0": "apache",
    "gnu gpl": "gpl",
    "gnu general public": "gpl",
    "lesser general public license": "lgpl",
    "library general public license": "lgpl",
    "gnu lgpl": "lgpl",
    "affero general public license": "agpl",
    "gnu agpl": "agpl",
    "mozilla public license": "mpl",
    "eclipse public license": "epl",
    "european union public licence": "eupl",
    "common development and distribution license": "cddl",
    "artistic license": "artistic",
    "boost software license": "bsl",
    "isc license": "isc",
    "zlib license": "zlib",
    "bsd license": "bsd",
    "bsd 2 clause": "bsd",
    "bsd 3 clause": "bsd",
    "redistribution and use in source and binary forms": "bsd",
    "do what the fuck you want to public license": "wtfpl",
    "this is free and unencumbered software released into the public domain": "unlicense",
    "creative commons attribution noncommercial noderivatives": "cc-by-nc-nd",
    "creative commons attribution noncommercial noderivs": "cc-by-nc-nd",
    "creative commons attribution noncommercial sharealike": "cc-by-nc-sa",
    "creative commons attribution noncommercial": "cc-by-nc",
    "creative commons attribution non commercial": "cc-by-nc",
    "creative commons attribution noderivatives": "cc-by-nd",
    "creative commons attribution noderivs": "cc-by-nd",
    "creative commons attribution sharealike": "cc-by-sa",
    "creative commons attribution share alike": "cc-by-sa",
    "creative commons attribution": "cc-by",
    "creative commons zero": "cc0",
    "open database license": "odbl",
    "sil open font license": "ofl",
    "server side public license": "sspl",
    "business source license": "busl",
    "all rights reserved": "proprietary",
    "proprietary and confidential": "proprietary",
}
LEADS = ("licensed under", "released under", "distributed under", "available under", "published under", "license is", "licence is")
SKIPPED = frozenset({"the", "a", "an", "terms", "of", "conditions", "and", "version", "gnu"})  #: words between a lead and a name
TAGS = ("spdx license identifier", "license expression")
_TAG = re.compile(rb"(?:spdx-license-identifier|license-expression)[\x20\t]*[:=][\x20\t]*([^\r\n]*)", re.I)

OPEN, SHARED, CLOSED = 1.0, 0.5, 0.0
_GNU = ("", "-only", "-or-later", "+")


@dataclass(frozen=True)
class Family:
    """Identifiers ``name-version ending`` of one label; no versions: the name alone."""

    label: str
    free: float
    names: tuple[str, ...]
    versions: tuple[str, ...] = ()
    endings: tuple[str, ...] = ("",)

    def identifiers(self) -> list[str]:
        return [(f"{n}-{v}" if v else n) + e for n in self.names for v in (*self.versions, "") for e in self.endings]


# Public licence identifiers, by family.
FAMILIES = (
    Family("mit", OPEN, ("MIT", "MIT-0", "MIT-Modern-Variant", "X11", "Expat")),
    Family("apache", OPEN, ("Apache",), ("1.0", "1.1", "2.0"), ("", "+")),
    Family("bsd", OPEN, ("BSD", "0BSD", "BSD-1-Clause", "BSD-2-Clause", "BSD-3-Clause", "BSD-4-Clause", "BSD-2-Clause-Patent", "BSD-3-Clause-Clear")),
    Family("isc", OPEN, ("ISC",)),
    Family("zlib", OPEN, ("Zlib", "libpng")),
    Family("bsl", OPEN, ("BSL",), ("1.0",)),
    Family("unlicense", OPEN, ("Unlicense",)),
    Family("wtfpl", OPEN, ("WTFPL",)),
    Family("python", OPEN, ("PSF", "Python"), ("2.0",)),
    Family("artistic", OPEN, ("Artistic",), ("1.0", "2.0")),
    Family("cc0", OPEN, ("CC0",), ("1.0",)),
    Family("ofl", OPEN, ("OFL",), ("1.0", "1.1")),
    Family("gpl", SHARED, ("GPL",), ("1.0", "2.0", "3.0"), _GNU),
    Family("lgpl", SHARED, ("LGPL",), ("2.0", "2.1", "3.0"), _GNU),
    Family("agpl", SHARED, ("AGPL",), ("1.0", "3.0"), _GNU),
    Family("mpl", SHARED, ("MPL",), ("1.0", "1.1", "2.0"), ("", "+", "-no-copyleft-exception")),
    Family("epl", SHARED, ("EPL",), ("1.0", "2.0")),
    Family("eupl", SHARED, ("EUPL",), ("1.0", "1.1", "1.2")),
    Family("cddl", SHARED, ("CDDL",), ("1.0", "1.1")),
    Family("odbl", SHARED, ("ODbL",), ("1.0",)),
    Family("sspl", CLOSED, ("SSPL",), ("1.0",)),
    Family("busl", CLOSED, ("BUSL",), ("1.1",)),
    Family("proprietary", CLOSED, ("Proprietary", "UNLICENSED")),
    *(Family(f"cc-by{k}".lower(), OPEN if not k else SHARED if k == "-SA" else CLOSED, (f"CC-BY{k}",), ("1.0", "2.0", "2.5", "3.0", "4.0")) for k in ("", "-SA", "-NC", "-ND", "-NC-SA", "-NC-ND")),
)
# Public exceptions that may follow "with".
EXCEPTIONS = frozenset(
    "classpath-exception-2.0 gcc-exception-2.0 gcc-exception-3.1 llvm-exception autoconf-exception-2.0 autoconf-exception-3.0 bison-exception-2.2 linux-syscall-note font-exception-2.0 "
    "openjdk-assembly-exception-1.0 openvpn-openssl-exception ocaml-lgpl-linking-exception wxwindows-exception-3.1 qt-lgpl-exception-1.1 qt-gpl-exception-1.0 swift-exception "
    "u-boot-exception-2.0 libtool-exception gpl-cc-1.0 universal-foss-exception-1.0".split()
)
_RANK = {"or": 1, "and": 2, "with": 3}
_SIGNS = re.compile(r"[A-Za-z0-9.+\-:]+|\S")


@cache
def identifiers() -> dict[str, Family]:
    """Every identifier, lower-cased."""
    return {i.lower(): f for f in FAMILIES for i in f.identifiers()}


@cache
def names() -> dict[tuple[str, ...], str]:
    """Names that may follow a lead, as words: identifiers, and names with "license" as in the phrases."""
    found = {tuple(w.decode() for w in plain_words(i.encode())): f.label for i, f in identifiers().items()}
    found |= {tuple(p.split()): label for p, label in (NOTICES | BASE).items()}
    return found


def known(token: str) -> bool:
    return token.lower() in identifiers() or token.lower().startswith("licenseref-")


def family(identifier: str) -> str:
    """Label of a whole identifier such as GPL-2.0-or-later; the identifier itself, lower-cased, if the table has none."""
    own = identifiers().get(identifier.lower())
    return own.label if own else identifier.lower()


def read(expression: str) -> tuple[list[str], str]:
    """The longest valid prefix of an expression in postfix order by the shunting yard, and its text; empty if none is valid.

    Operands are known identifiers and references; ``with`` joins a single identifier and a known exception; a slash
    between identifiers is the old sign for or.
    """
    out: list[str] = []
    stack: list[str] = []
    best: tuple[list[str], str] = ([], "")
    before = ""  # kind of the token before: "", operand, exception, operator, with, open, close
    for m in _SIGNS.finditer(expression):
        token = m[0]
        word = "or" if token == "/" else token.lower()
        if word in _RANK:
            if before not in ("operand", "exception", "close") or word == "with" and before != "operand":
                break
            while stack and stack[-1] != "(" and _RANK[stack[-1]] >= _RANK[word]:
                out.append(stack.pop())
            stack.append(word)
            before = "with" if word == "with" else "operator"
        elif token == "(":
            if before not in ("", "operator", "open"):
                break
            stack.append(token)
            before = "open"
        elif token == ")":
            if before not in ("operand", "exception", "close") or "(" not in stack:
                break
            while stack[-1] != "(":
                out.append(stack.pop())
            stack.pop()
            before = "close"
        elif before == "with":
            if word not in EXCEPTIONS:
                break
            out.append(token)
            before = "exception"
        elif before in ("", "operator", "open") and known(token):
            out.append(token)
            before = "operand"
        else:
            break
        if before in ("operand", "exception", "close") and "(" not in stack:
            best = out + stack[::-1], expression[: m.end()]
    return best


def parse(expression: str) -> list[str] | None:
    """A whole expression in postfix order; None if it is malformed or empty."""
    postfix, text = read(expression)
    return postfix if postfix and text.strip() == expression.strip() else None


def evaluate(postfix: list[str]) -> tuple[frozenset[str], float]:
    """Labels named, and how free use is: 1 open, 0.5 shared alike, 0 unknown or closed. Or: the better; and: the worse.

    An exception (with) leaves the licence's label and raises shared-alike terms to 0.75.
    """
    stack: list[tuple[frozenset[str], float]] = []
    for token in postfix:
        if token == "with":
            stack.pop()
            found, free = stack.pop()
            stack.append((found, max(free, 0.75) if free else free))
        elif token in ("and", "or"):
            (b, fb), (a, fa) = stack.pop(), stack.pop()
            stack.append((a | b, max(fa, fb) if token == "or" else min(fa, fb)))
        else:
            own = identifiers().get(token.lower())
            stack.append((frozenset([family(token)]), own.free if own else CLOSED))
    return stack[0]


def named_after(words: list[str], at: int) -> str | None:
    """Label of the longest name that starts at a word, or after the few small words there."""
    longest = max(map(len, names()))
    for skip in range(5):
        for n in range(min(longest, len(words) - at - skip), 0, -1):
            if label := names().get(tuple(words[at + skip : at + skip + n])):
                return label
        if at + skip >= len(words) or words[at + skip] not in SKIPPED:
            return None
    return None


def automaton() -> ahocorasick.Automaton:
    """All phrases, leads and tags between spaces, so that they match whole words only."""
    found = ahocorasick.Automaton()
    for phrase, kind in [*((p, ("more", v)) for p, v in NOTICES.items()), *((p, ("lead", "")) for p in LEADS), *((t, ("tag", "")) for t in TAGS), *((p, ("base", v)) for p, v in BASE.items())]:
        found.add_word(f" {phrase} ", (len(phrase) + 2, *kind))
    found.make_automaton()
    return found


def _outer(found: list[tuple[int, int, str]]) -> list[tuple[int, int, str]]:
    """Spans that do not lie inside a longer one."""
    out, reach = [], -1
    for start, end, label in sorted(found, key=lambda m: (m[0], -m[1])):
        if end > reach or out and (start, end) == out[-1][:2]:
            out.append((start, end, label))
            reach = max(reach, end)
    return out


def scan(text: bytes | None, phrases: ahocorasick.Automaton) -> dict:
    """Counts, places, labels and expressions of one text; see ``scan_licenses``."""
    words = plain_words(text)
    joined = f" {b' '.join(words).decode('utf-8', 'replace')} "
    n_base, first, last, at, seen = 0, None, None, 0, 0
    base: set[str] = set()
    more: list[tuple[int, int, str]] = []  # start, end and label of the other evidence
    tagged, free = False, []
    hits = sorted((end - size + 1, size, kind, label) for end, (size, kind, label) in phrases.iter(joined))
    for start, size, kind, label in hits:
        seen += joined.count(" ", at, start)
        at = start
        if kind == "base":
            n_base, first, last = n_base + 1, seen if first is None else first, seen
            base.add(label)
        elif kind == "more":
            more.append((start, start + size - 1, label))
        elif kind == "lead":
            after = joined[start + size : start + size + 200].split(" ")
            if name := named_after([w for w in after if w], 0):
                more.append((start, start + size - 1, name))
        tagged |= kind == "tag"
    # a phrase inside a longer one says no more than that
    more = _outer(more)
    labels = {label for _, _, label in more}
    expressions: list[str] = []
    for m in _TAG.finditer(text) if tagged else ():
        postfix, kept = read(re.sub(r"(\*/|-->|#>).*$", "", m[1].decode("utf-8", "replace")).strip().strip("\"',;"))
        if postfix:
            found, value = evaluate(postfix)
            labels |= found
            free.append(value)
            expressions.append(kept)
    labels |= base
    # one minus the chance that all the evidence is wrong
    doubt = (0.1 if expressions else 1.0) * 0.2 ** min(n_base, 3) * 0.4 ** min(3, len(more))
    return {
        "n_words": len(words), "n_base": n_base, "first_word": first, "last_word": last, "base_labels": ",".join(sorted(base)),
        "labels": ",".join(sorted(labels)), "score": 1.0 - doubt, "expressions": expressions, "free_use": min(free) if free else None,
    }


SCHEMA = (
    "doc_id long, n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, "
    "score double, expressions array<string>, free_use double"
)


def scan_licenses(docs: DataFrame) -> DataFrame:
    """A row for each row of ``docs(doc_id, text)``.

    n_base counts the places of the base phrases, first_word and last_word are their smallest and largest starts (null
    without any), base_labels and labels are sorted, distinct and comma-joined (empty without any), score is the strength
    of the evidence, expressions are the tagged licence expressions that parse, free_use the least of their values (null
    without any). A null text is an empty one; repeated rows come back repeated; extra columns are ignored.
    """

    def make():
        phrases = automaton()

        def work(batch: pa.RecordBatch) -> dict:
            rows = [scan(t, phrases) for t in raw(batch, "text")]
            return {"doc_id": batch.column("doc_id")} | {k: [r[k] for r in rows] for k in rows[0]}

        return work

    return map_rows(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), SCHEMA, make)


def query(spark, sf_dir: str) -> DataFrame:
    """Licence evidence of every document."""
    return scan_licenses(table(spark, sf_dir, "documents", "doc_id", "text"))
