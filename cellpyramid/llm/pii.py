"""Personal data: candidate spans, boosted trees over format and context, calibrated thresholds; DataFrame functions only.

Four base kinds have exact formats (e-mail, IP address, card number, international phone number). Wide generators propose
more spans, which may overlap: long mixed tokens (secrets), digit groups (national phone and identity numbers) and spelled
out e-mail addresses. Boosted trees score these from their format and the words on both sides; they are fitted on proposals
from a bounded sample of the documents and on invented ones, and the score's threshold is calibrated for precision on the
half of them that a hash holds out. Proposals clear of base spans (a secret may hold card numbers whole) are taken in the
order of their score, each unless it overlaps one that is already taken.

Regular expressions avoid group repetitions over long input (Java's engine recurses on them) and restarts inside a run
(quadratic). Places come from the lengths of matches and of the text between them, contexts from these pieces, and overlaps
from binary searches in sorted spans, so a text with very many spans costs about its length. The expressions are SQL text
in one projection after another, which Spark evaluates once each.
"""

from __future__ import annotations

import math
import re
import zlib
from collections import Counter
from dataclasses import dataclass
from functools import cache

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import boosted
from .common import table

BASE_KINDS = ("email", "ip", "card", "phone")
MORE_KINDS = ("secret", "number", "spelled_email")
SPAN = "struct<kind:string,start:bigint,end:bigint>"

_LOCAL = "A-Za-z0-9._%+-"
# The run before the @ is taken whole: from its start or from the end of the match before, never from inside it.
EMAIL = rf"(?:\G|(?<![{_LOCAL}]))[{_LOCAL}]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
IP = r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++"
DIGIT_RUN = r"[0-9][0-9\x20-]*[0-9]"  # split at two separators in a row: digits with single separators
PHONE = r"\+[0-9][\x20().0-9-]+[0-9]"
SECRET = r"(?<![A-Za-z0-9_+/=-])[A-Za-z0-9_+/=-]{20,}+"
# Gives back trailing separators. A run is walked back in vain only if it has no digit after its sixth character, so at
# most a few starts of a run cost its length.
NUMBER = r"(?<![0-9A-Za-z.+-])\(?[0-9][0-9().\x20-]{5,}(?<=[0-9])"
SPELLED = r"[A-Za-z0-9_%+-]{1,64}+ ?[\[(]at[\])] ?[A-Za-z0-9-]{1,64}+ ?[\[(]dot[\])] ?[A-Za-z]{2,24}+"
CONTEXT = 24  #: code points on either side of a span that are read as its context

# Words of the context that speak for a secret, or for a number of a person.
SECRET_WORDS = ("token", "secret", "key", "passw", "pwd", "auth", "bearer", "credential")
PERSON_WORDS = ("phone", "tel", "call", "mobile", "fax", "ssn", "social", "passport", "dob", "iban", "contact")

_NO_SPANS = "cast(array() as array<struct<start:bigint,end:bigint,found:string,before:string,after:string>>)"


# ---------------------------------------------------------------------------------------------- expressions


def _text(pattern: str) -> str:
    """A pattern as a SQL literal that takes no escapes."""
    assert '"' not in pattern
    return f'r"{pattern}"'


def _let(value: str, name: str, body: str) -> str:
    return f"element_at(transform(array({value}), {name} -> {body}), 1)"


def _kept(value: str):
    """The value behind a draw that always succeeds, which the optimiser takes for random. Filters then stay above the steps:
    pushed down, or turned into constraints, they would be written out in the terms of all steps, many times over."""
    return F.expr(f"CASE WHEN rand(0) < 2 THEN {value} END")


def _settled(df: DataFrame, name: str, value: str) -> DataFrame:
    """``df`` with a column that comes out of a generator of one row: no filter on it is pushed below."""
    keep = [c for c in df.columns if c != name]
    return df.select(*[F.col(f"`{c}`") for c in keep], F.expr(f"explode(array({value}))").alias(name))


def _starts(sizes: str) -> str:
    """Starts of matches from structs (g, m) of the length before each and its own, in blocks of 128: near linear."""
    out = "cast(array() as array<bigint>)"
    block = (
        f"transform(sequence(0, (size(sz) - 1) div 128), b -> aggregate(slice(sz, b * 128 + 1, 128), named_struct('at', 0L, 'out', {out}), "
        "(a, s) -> named_struct('at', a.at + s.g + s.m, 'out', concat(a.out, array(a.at + s.g)))))"
    )
    joined = "flatten(transform(bl, (b, k) -> " + _let("aggregate(slice(bl, 1, k), 0L, (a, q) -> a + q.at)", "base", "transform(b.out, x -> x + base)") + "))"
    return _let(sizes, "sz", _let(block, "bl", joined))


def located(text: str, pattern: str, when: str = "true", context: int = 0) -> str:
    """Matches in order: array of struct(start, end, found, before, after), places in code points, the end open.

    The text between matches and the matches are laid end to end. before and after are the ``context`` code points on
    either side, as far as they lie in the text up to the neighbouring matches and in the match before.
    """
    p = _text(pattern)
    sizes = "transform(fs, (m, i) -> named_struct('g', cast(char_length(coalesce(get(gs, i), '')) as bigint), 'm', cast(char_length(m) as bigint)))"
    before, after = "''", "''"
    if context:
        before, after = f"right(concat(coalesce(get(fs, i - 1), ''), coalesce(get(gs, i), '')), {context})", f"left(coalesce(get(gs, i + 1), ''), {context})"
    spans = f"transform(fs, (m, i) -> named_struct('start', get(st, i), 'end', get(st, i) + char_length(m), 'found', m, 'before', {before}, 'after', {after}))"
    laid = _let(f"split({text}, {p}, -1)", "gs", _let(_starts(sizes), "st", spans))
    found = _let(f"regexp_extract_all({text}, {p}, 0)", "fs", f"CASE WHEN size(fs) > 0 THEN {laid} ELSE {_NO_SPANS} END")
    return f"CASE WHEN {when} THEN {found} ELSE {_NO_SPANS} END"


def _luhn(digits: str) -> str:
    """Whether the check digit of a string of digits holds; every second digit from the right is doubled."""
    value = "ascii(substring(rd, i, 1)) - 48"
    step = f"(a, i) -> a + CASE WHEN i % 2 = 1 THEN {value} ELSE 2 * ({value}) - CASE WHEN {value} > 4 THEN 9 ELSE 0 END END"
    return _let(f"reverse({digits})", "rd", f"aggregate(sequence(1, length(rd)), 0, {step}) % 10 = 0")


def _cards(runs: str) -> str:
    """Digit groups of ``runs`` (digits, blanks and hyphens) that are card numbers."""
    apart = _text(r"[\x20-]{2,}")
    spans = "transform(ps, (p, i) -> named_struct('start', get(st, i) + r.start, 'end', get(st, i) + r.start + char_length(p), 'found', p, 'before', '', 'after', ''))"
    # swapped roles: the parts are what is found, the separators are the gaps before them
    sizes = "transform(ps, (p, i) -> named_struct('g', cast(char_length(coalesce(get(se, i - 1), '')) as bigint), 'm', cast(char_length(p) as bigint)))"
    many = _let(f"split(r.found, {apart}, -1)", "ps", _let(f"regexp_extract_all(r.found, {apart}, 0)", "se", _let(_starts(sizes), "st", spans)))
    groups = f"flatten(transform(filter({runs}, r -> char_length(r.found) >= 16), r -> CASE WHEN r.found rlike {apart} THEN {many} ELSE array(r) END))"
    digits = f"regexp_replace(s.found, {_text('[ -]+')}, '')"
    return f"filter({groups}, s -> " + _let(digits, "d", f"CASE WHEN length(d) BETWEEN 16 AND 19 THEN {_luhn('d')} ELSE false END") + ")"


def _base(text: str) -> dict[str, str]:
    """Spans of each base kind in order of place."""
    part = r"0*(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[0-9]{1,2})"
    small = _text(rf"^(?:{part}\.){{3}}{part}$")
    runs = located(text, DIGIT_RUN, f"{text} rlike {_text('[0-9][ -]?[0-9]')}")
    return {
        "email": located(text, EMAIL, f"instr({text}, '@') > 0"),
        "ip": f"filter({located(text, IP, f'{text} rlike ' + _text('[0-9][.][0-9]'))}, s -> s.found rlike {small})",
        "card": _let(runs, "runs", _cards("runs")),
        "phone": f"filter({located(text, PHONE, f'''instr({text}, '+') > 0''')}, s -> length(regexp_replace(s.found, '[^0-9]+', '')) BETWEEN 8 AND 15)",
    }


def _before(spans: str, place: str) -> str:
    """How many of sorted ``spans`` start before a place, by binary search."""
    return f"aggregate(transform(sequence(0, 20), j -> cast(shiftleft(1, 20 - j) as int)), 0, (at, w) -> CASE WHEN at + w <= size({spans}) AND get({spans}, at + w - 1).start < {place} THEN at + w ELSE at END)"


def _holds(span: str, spans: str) -> str:
    """Whether every one of sorted ``spans`` that a span overlaps lies inside it."""
    upto = lambda place, end: _let(_before(spans, place), "k", f"k = 0 OR get({spans}, k - 1).`end` <= {end}")
    return f"{upto(f'{span}.start', f'{span}.start')} AND {upto(f'{span}.`end`', f'{span}.`end`')}"


def _meets(span: str, spans: str) -> str:
    """Whether a span overlaps one of sorted spans that do not overlap each other."""
    return _let(_before(spans, f"{span}.`end`"), "k", f"k > 0 AND get({spans}, k - 1).`end` > {span}.start")


# ---------------------------------------------------------------------------------------------- proposals

MIXED = "[A-Za-z][0-9]|[0-9][A-Za-z]"  #: where letters and digits meet
FEATURES = ("generator", "length", "digits", "letters", "groups", "cases", "distinct", "secret_words", "person_words", "assigned", "quoted", "mixed")


def describe(generator: int, found: str, before: str, after: str = "") -> list[float]:
    """Features of a proposal, as ``_describe`` computes them in columns."""
    low = before.lower()
    return [
        float(generator), float(len(found)), float(len(re.sub("[^0-9]", "", found))), float(len(re.sub("[^A-Za-z]", "", found))),
        float(len(re.findall("[0-9]+", found))), float(bool(re.search("[a-z]", found)) + bool(re.search("[A-Z]", found))), float(len(set(found[:64]))),
        float(any(w in low for w in SECRET_WORDS)), float(any(w in low for w in PERSON_WORDS) or any(w in after.lower() for w in PERSON_WORDS)),
        float(bool(re.search(r"[=:]\s*[\"']?$", before))), float(bool(re.search(r"^[\"']", after))), float(len(re.findall(MIXED, found))),
    ]


def _describe(c: str) -> list[str]:
    """The features of a candidate struct as SQL text."""
    count = lambda kept: f"cast(length(regexp_replace({c}.found, '[^{kept}]+', '')) as double)"
    one = lambda test: f"CASE WHEN {test} THEN 1D ELSE 0D END"
    any_of = lambda text, words: f"lower({text}) rlike '{'|'.join(words)}'"
    return [
        f"cast({c}.g as double)", f"cast(char_length({c}.found) as double)", count("0-9"), count("A-Za-z"), f"cast(size(regexp_extract_all({c}.found, '[0-9]+', 0)) as double)",
        f"{one(f'{c}.found rlike {chr(39)}[a-z]{chr(39)}')} + {one(f'{c}.found rlike {chr(39)}[A-Z]{chr(39)}')}", f"cast(size(array_distinct(split(left({c}.found, 64), ''))) as double)",
        one(any_of(f"{c}.before", SECRET_WORDS)), one(f"{any_of(f'{c}.before', PERSON_WORDS)} OR {any_of(f'{c}.after', PERSON_WORDS)}"),
        one(f"{c}.before rlike r'[=:]\\s*[\"\\x27]?$'"), one(f"{c}.after rlike r'^[\"\\x27]'"), f"cast(size(regexp_extract_all({c}.found, '{MIXED}', 0)) as double)",
    ]


@dataclass(frozen=True)
class Detector:
    model: boosted.Model
    threshold: float


@dataclass(frozen=True)
class Settings:
    sample: int = 2000  #: documents that proposals are drawn from for fitting, at most
    sample_chars: int = 20_000  #: characters read of each of them, at a place that its id decides
    proposals: int = 6000  #: proposals of the sample that are used, at most
    invented: int = 3000  #: proposals made up beside them, for formats that the sample lacks
    precision: float = 0.995  #: least precision on the held-out half


def valid(generator: int, found: str) -> bool:
    """Whether a proposal has the format of personal data, by validators stricter than the generators: the label.

    Secrets: letters and digits that alternate, of high entropy, without a long word or path. Numbers: national phone and identity
    number formats with plausible fields; dates, versions and bare runs of digits have none.
    """
    if generator == 0:
        n = Counter(found)
        entropy = -sum(v / len(found) * math.log2(v / len(found)) for v in n.values())
        return entropy >= 3 and len(re.findall(MIXED, found)) >= 2 and not re.search("[a-z]{12}", found) and found.count("/") <= len(found) / 16
    if generator == 1:
        social = re.fullmatch(r"([0-9]{3})-([0-9]{2})-([0-9]{4})", found)
        if social:
            return social[1] not in ("000", "666") and social[1] < "900" and social[2] != "00" and social[3] != "0000"
        return bool(re.fullmatch(r"(?:\([0-9]{3}\) ?|[0-9]{3}[\x20.-])[0-9]{3}[\x20.-][0-9]{4}|0[0-9]{2,4}[\x20-][0-9]{3,4}[\x20-]?[0-9]{3,4}", found))
    return True


def proposals(text: str) -> list[tuple[int, str, str, str]]:
    """``(generator, found, before, after)`` of a text on the driver, clear of base spans."""
    taken = [m.span() for p in (r"[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++", IP, PHONE, r"(?<![0-9-])[0-9](?:[\x20-]?[0-9]){15,18}(?![0-9])") for m in re.finditer(p, text)]
    out = []
    for g, pattern in enumerate((SECRET, NUMBER, SPELLED)):
        for m in re.finditer(pattern, text):
            if not any(a < m.end() and m.start() < b for a, b in taken) and (g or re.search("[0-9]", m[0]) and re.search("[A-Za-z]", m[0])):
                out.append((g, m[0], text[max(0, m.start() - CONTEXT) : m.start()], text[m.end() : m.end() + CONTEXT]))
    return out


def sampled(docs: DataFrame, s: Settings) -> list[tuple[int, str, str, str]]:
    """Proposals from a bounded sample of ``docs(doc_id, text)``, the documents with the least hashes of their ids."""
    usable = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").where("doc_id is not null")
    total = usable.select("doc_id").count()
    if not total:
        return []
    order = F.pmod(F.xxhash64("doc_id", F.lit(7)), F.lit(1_000_000_007))
    start = F.pmod(F.xxhash64("doc_id", F.lit(8)), F.greatest(F.length("text") - s.sample_chars, F.lit(1))) + 1
    near = usable.where("text is not null").where(order < int(min(1.0, 1.5 * s.sample / total) * 1_000_000_007) + 1)
    rows = near.select(order.alias("o"), "doc_id", F.col("text").substr(start.cast("int"), F.lit(s.sample_chars)).alias("text")).orderBy("o", "doc_id", "text").limit(s.sample).collect()
    return [p for r in rows for p in proposals(r["text"])][: s.proposals]


@cache
def _invented(examples: int) -> tuple[tuple[int, str, str, str], ...]:
    rng = np.random.default_rng(11)
    pick = lambda *xs: xs[rng.integers(len(xs))]
    some = lambda chars, n: "".join(rng.choice(list(chars), n))
    digits = lambda n: some("0123456789", n)
    mixed = "ABCDEFGHJKLMNPQRSTUVWXYZabcdefghijkmnopqrstuvwxyz0123456789"

    def one() -> tuple[int, str, str, str]:
        before = pick("the report said ", "in chapter ", "on page ", "see figure ", "version ", "a total of ", "", "with ", "was 12 ", 'x = "')
        after = pick(" and then", ".", ", which", "", '"', " of the")
        kind = int(rng.integers(6))
        if kind == 0:
            return 0, some("0123456789abcdef", int(rng.integers(24, 65))), pick('token = "', "api key: ", "secret=", "password: ", "auth ", before), pick('"', after)
        if kind == 1:
            return 0, some(mixed, int(rng.integers(20, 50))), pick("key=", "token: ", 'secret = "', before), pick('"', after)
        if kind == 2:
            return 0, pick(some("abcdefghijklmnopqrstuvwxyz", int(rng.integers(20, 40))) + digits(1), "a1" * int(rng.integers(10, 30)), "=" * 30 + "a1", "/".join(some("abcdefgh", 9) for _ in range(4)) + "/1", "-".join(some("etaoinshr", 9) for _ in range(3)) + "-2"), before, after
        if kind == 3:
            return 1, pick(f"{digits(3)}-{digits(3)}-{digits(4)}", f"({digits(3)}) {digits(3)}-{digits(4)}", f"{digits(3)}-{digits(2)}-{digits(4)}", f"0{digits(2)} {digits(4)} {digits(4)}"), pick("call me at ", "phone: ", "tel. ", "ssn: ", "mobile ", "contact ", before), after
        if kind == 4:
            return 1, pick(digits(int(rng.integers(7, 20))), f"{digits(4)}-{digits(2)}-{digits(2)}", f"{digits(2)}.{digits(2)}.{digits(4)}", f"{digits(3)} {digits(3)} {digits(3)}", f"{digits(1)}.{digits(1)}.{digits(4)}"), pick(before, "dated ", "id ", "number "), after
        return 2, f"{some('abcdefgh', 6)} {pick('(at)', '[at]')} {some('abcdefgh', 5)} {pick('(dot)', '[dot]')} com", pick("mail ", before, "contact: "), after

    return tuple(one() for _ in range(examples))


def fitted(drawn: list[tuple[int, str, str, str]], s: Settings = Settings()) -> Detector:
    """Trees on the proposals whose hash is even, their threshold calibrated on the others."""
    rows = [*drawn, *_invented(s.invented)]
    x = np.array([describe(*p) for p in rows])
    y = np.array([valid(p[0], p[1]) for p in rows], float)
    held = np.array([zlib.crc32("\0".join(map(str, p)).encode()) % 2 == 1 for p in rows])
    model = boosted.fit(x[~held], y[~held])
    p = 1 / (1 + np.exp(-model.raw(x[held])))
    order = np.argsort(-p, kind="stable")
    right = np.cumsum(y[held][order]) / np.arange(1, len(order) + 1)
    last = np.append(p[order][1:] < p[order][:-1], True)  # a threshold takes all of equal scores
    good = np.flatnonzero((right >= s.precision) & last)
    if not len(good):
        return Detector(model, 1.1)
    low = p[order][good[-1]]
    below = p[p < low]
    return Detector(model, float((low + below.max()) / 2 if len(below) else low / 2))  # between two scores: no rounding decides


def detector(docs: DataFrame | None = None, s: Settings = Settings()) -> Detector:
    """The detector for a table: fitted on a bounded sample of its proposals and on invented ones (only these without a table)."""
    return fitted(sampled(docs, s) if docs is not None else [], s)


# ---------------------------------------------------------------------------------------------- spans


def find(docs: DataFrame, own: Detector | None = None) -> DataFrame:
    """``docs`` with ``pii``, a struct of base spans by kind and of all spans (kind, start, end; code points, end open).

    A null text is an empty one and has no spans. Spans of one kind never overlap. A column named pii is replaced. Without
    a detector one is fitted on ``docs`` (doc_id, text). Filters on what comes out are not pushed below.
    """
    own = own or detector(docs)
    text = "__pii_text"
    base = _base(text)
    out = docs.withColumn(text, _kept("coalesce(text, '')"))
    out = out.withColumns({f"__pii_{k}": _kept(v) for k, v in base.items()})
    made = {
        0: f"filter({located(text, SECRET, f'{text} rlike {chr(39)}[0-9]{chr(39)}', CONTEXT)}, s -> s.found rlike '[0-9]' AND s.found rlike '[A-Za-z]')",
        1: located(text, NUMBER, f"{text} rlike {_text('[0-9][().]?[ -]?[0-9]')}", CONTEXT),
        2: located(text, SPELLED, f"{text} rlike {_text('[[(]at[])]'.replace('[[', '[' + chr(92) + '[').replace('[])]', '[' + chr(92) + '])]'))}", CONTEXT),
    }
    out = out.withColumns({f"__pii_made{g}": _kept(v) for g, v in made.items()})
    # a secret may hold digits that make a card number; it is kept beside them, so that no part of it stays in the text
    clear = lambda g: " AND ".join(_holds("s", "__pii_card") if g == 0 and k == "card" else f"NOT {_meets('s', f'__pii_{k}')}" for k in BASE_KINDS)
    every = ", ".join(f"transform(filter(__pii_made{g}, s -> {clear(g)}), s -> named_struct('g', {g}, 'start', s.start, 'end', s.`end`, 'found', s.found, 'before', s.before, 'after', s.after))" for g in made)
    some = " OR ".join(f"size(__pii_made{g}) > 0" for g in made)
    kind = "cast(array() as array<struct<g:int,start:bigint,end:bigint,found:string,before:string,after:string>>)"
    out = out.withColumn("__pii_all", _kept(f"CASE WHEN {some} THEN concat({every}) ELSE {kind} END"))
    score = _let(f"array({', '.join(_describe('c'))})", "f", own.model.score_text([f"get(f, {i})" for i in range(len(FEATURES))]))
    scored = f"transform(__pii_all, c -> named_struct('g', c.g, 'start', c.start, 'end', c.`end`, 'score', {score}))"
    out = out.withColumn("__pii_good", _kept(f"filter({scored}, c -> c.score >= {own.threshold!r}D)"))
    # of each generator apart, in order of place: they overlap only across generators
    out = out.withColumn("__pii_by", _kept(f"CASE WHEN size(__pii_good) > 0 THEN transform(sequence(0, {len(MORE_KINDS) - 1}), g -> filter(__pii_good, c -> c.g = g)) END"))
    met = f"exists(sequence(0, {len(MORE_KINDS) - 1}), g -> g <> c.g AND {_meets('c', 'get(__pii_by, g)')})"
    out = out.withColumn("__pii_met", _kept(f"CASE WHEN __pii_by IS NULL THEN __pii_good ELSE filter(__pii_good, c -> {met}) END"))
    # greedy: the best first, taken if it starts after the end of what is taken before it
    ranked = "array_sort(__pii_met, (a, b) -> CASE WHEN a.score > b.score THEN -1 WHEN a.score < b.score THEN 1 WHEN a.start < b.start THEN -1 WHEN a.start > b.start THEN 1 ELSE a.g - b.g END)"
    taken = f"aggregate({ranked}, filter(__pii_met, c -> false), (t, c) -> CASE WHEN {_meets('c', 't')} THEN t ELSE array_insert(t, {_before('t', 'c.start')} + 1, c) END)"
    out = out.withColumn("__pii_taken", _kept(f"CASE WHEN size(__pii_met) > 0 THEN {taken} ELSE __pii_met END"))
    lone = "CASE WHEN size(__pii_met) > 0 THEN filter(__pii_good, c -> NOT " + met + ") ELSE __pii_good END"
    name = f"element_at(array({', '.join(repr(k) for k in MORE_KINDS)}), c.g + 1)"
    more = f"transform(array_sort(concat({lone}, __pii_taken), (a, b) -> CASE WHEN a.g <> b.g THEN a.g - b.g WHEN a.start < b.start THEN -1 ELSE 1 END), c -> named_struct('kind', {name}, 'start', c.start, 'end', c.`end`))"
    out = out.withColumn("__pii_more", _kept(more))
    told = ", ".join(f"transform(__pii_{k}, s -> named_struct('kind', '{k}', 'start', s.start, 'end', s.`end`))" for k in BASE_KINDS)
    out = out.withColumn("__pii_base", _kept(f"concat({told})"))
    counts = ", ".join(f"'n_{k}', cast(size(__pii_{k}) as bigint)" for k in BASE_KINDS)
    out = _settled(out, "pii", f"named_struct({counts}, 'base', __pii_base, 'spans', concat(__pii_base, __pii_more))")
    return out.select(*[f"`{c}`" for c in dict.fromkeys([*docs.columns, "pii"])])


def redact(docs: DataFrame, own: Detector | None = None) -> DataFrame:
    """``docs`` with every span of text replaced by its kind in brackets; overlapping spans become one, named by the first.

    A null text stays null; the columns and their order stay.
    """
    kinds = ", ".join(repr(k) for k in (*BASE_KINDS, *MORE_KINDS))
    found = find(docs.select("*"), own).withColumn("__pii_by", _kept(f"CASE WHEN size(pii.spans) > 0 THEN transform(array({kinds}), k -> filter(pii.spans, s -> s.kind = k)) END"))
    found = found.withColumn("__pii_order", _kept("sort_array(transform(pii.spans, s -> named_struct('start', s.start, 'minus_end', -s.`end`, 'kind', s.kind)))"))
    # the farthest end of the spans that start before a place: each kind's last one, since spans of a kind do not overlap
    far = lambda place: "array_max(transform(__pii_by, b -> " + _let(_before("b", place), "k", "CASE WHEN k > 0 THEN get(b, k - 1).`end` ELSE 0L END") + "))"
    head = f"(i = 0 OR get(__pii_order, i - 1).start < s.start) AND {far('s.start')} <= s.start"
    found = found.withColumn("__pii_heads", _kept(f"CASE WHEN __pii_by IS NOT NULL THEN filter(__pii_order, (s, i) -> {head}) END"))
    ends = f"transform(__pii_heads, (s, i) -> named_struct('start', s.start, 'end', {far(f'coalesce(get(__pii_heads, i + 1).start, {2**62}L)')}, 'kind', s.kind))"
    found = found.withColumn("__pii_heads", _kept(ends))
    # cut in blocks of about the root of their number, since a place in a text is found by walking to it
    width = "cast(ceil(sqrt(size(__pii_heads))) as int)"
    first = f"CASE WHEN b = 0 THEN 0L ELSE get(__pii_heads, b * {width} - 1).`end` END"
    until = f"CASE WHEN (b + 1) * {width} < size(__pii_heads) THEN get(__pii_heads, (b + 1) * {width} - 1).`end` ELSE cast(char_length(text) as bigint) END"
    piece = "concat(substring(bt, cast(p - bf + 1 as int), cast(s.start - p as int)), '[', upper(s.kind), ']')"
    pieces = "transform(hs, (s, i) -> " + _let("CASE WHEN i = 0 THEN bf ELSE get(hs, i - 1).`end` END", "p", piece) + ")"
    rest = "substring(bt, cast(coalesce(element_at(hs, -1).`end`, bf) - bf + 1 as int))"
    block = _let(first, "bf", _let(f"substring(text, cast(bf + 1 as int), cast(({until}) - bf as int))", "bt", _let(f"slice(__pii_heads, b * {width} + 1, {width})", "hs", f"concat(array_join({pieces}, ''), {rest})")))
    blocks = f"array_join(transform(sequence(0, (size(__pii_heads) - 1) div {width}), b -> {block}), '')"
    return _settled(found, "text", f"CASE WHEN __pii_by IS NOT NULL THEN {blocks} ELSE text END").select(*[f"`{c}`" for c in docs.columns])


def query(spark, sf_dir: str) -> DataFrame:
    """Spans of personal data in every document."""
    found = find(table(spark, sf_dir, "documents", "doc_id", "text")).select("doc_id", "pii")
    told = lambda spans: F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")
    return found.select(
        F.col("doc_id").cast("long").alias("doc_id"), *[F.col(f"pii.n_{k}").alias(f"n_{k}") for k in BASE_KINDS],
        F.sha2(told("pii.base").cast("binary"), 256).alias("base_sha256"), told("pii.spans").alias("spans"),
    )
