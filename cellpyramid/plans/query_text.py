"""A small query language.

    REGIONS OF house_map WHERE density >= 100 AND share(price IN [400000, inf)) >= 0.7 AND area >= 100 CONFIDENCE 0.9
    RANGE(age) OF REGIONS OF house_map WHERE density >= 5 AND share(price IN [150000, 300000]) IN [0.7, 1] WITHIN 'nation:7'
"""

from __future__ import annotations

import re
from collections.abc import Callable

from ..spec import INF, AttrCondition, Interval, Place, RegionQuery

_TOKEN = re.compile(r"\s*(?:(>=|<=|[><=(),\[\]])|'([^']*)'|([A-Za-z_][A-Za-z_0-9]*)|([-+]?(?:\d+\.?\d*(?:[eE][-+]?\d+)?|\.\d+|inf)))")


class _Reader:
    def __init__(self, text: str):
        self.items, at = [], 0
        text = text.rstrip()
        while at < len(text):
            m = _TOKEN.match(text, at)
            if not m:
                raise ValueError(f"cannot read {text[at : at + 20]!r}")
            kind = ("sign", "text", "word", "number")[m.lastindex - 1]
            value = m[m.lastindex]
            self.items.append(("number", value) if value.lower() == "inf" else (kind, value))
            at = m.end()
        self.at = 0

    def peek(self) -> str:
        return self.items[self.at][1].upper() if self.at < len(self.items) else ""

    def take(self, *wanted: str, kind: str | None = None) -> str:
        if self.at >= len(self.items):
            raise ValueError(f"the query ends where {' or '.join(wanted) or kind} was expected")
        k, v = self.items[self.at]
        if wanted and v.upper() not in wanted or kind and k != kind:
            raise ValueError(f"{v!r} where {' or '.join(wanted) or kind} was expected")
        self.at += 1
        return v

    def number(self) -> float:
        return float(self.take(kind="number"))

    def interval(self) -> Interval:
        """A bracketed interval; round brackets are open ends."""
        left = self.take("[", "(")
        lo = self.number()
        self.take(",")
        hi = self.number()
        right = self.take("]", ")")
        if lo > hi:
            raise ValueError(f"an interval from {lo} to {hi} is empty")
        return Interval(lo, hi, left == "(" and lo > -INF, right == ")" and hi < INF)

    def bounds(self) -> Interval:
        sign = self.take(">=", ">", "<=", "<", "IN")
        if sign.upper() == "IN":
            return self.interval()
        v = self.number()
        return Interval(v, INF, sign == ">") if sign[0] == ">" else Interval(-INF, v, False, sign == "<")


def parse(text: str, place: Callable[[str], Place] | None = None) -> tuple[str, RegionQuery]:
    """The map's name and the query; ``place`` turns a name into a box."""
    r = _Reader(text)
    returns: tuple[str, ...] = ("REGION",)
    if r.peek() in ("RANGE", "MEAN", "STD", "SUM", "COUNT"):
        name = r.take().upper()
        returns = (name,)
        if name != "COUNT":
            r.take("(")
            returns = (name, r.take(kind="word"))
            r.take(")")
        r.take("OF")
    r.take("REGIONS")
    r.take("OF")
    source = r.take(kind="word")
    density = area = None
    conditions: list[AttrCondition] = []
    if r.peek() == "WHERE":
        r.take()
        while True:
            what = r.take("DENSITY", "AREA", "SHARE").upper()
            if what == "SHARE":
                r.take("(")
                attr = r.take(kind="word")
                within = r.bounds()
                r.take(")")
                share = r.bounds()
                conditions.append(AttrCondition(attr, within, Interval(max(0.0, share.lo), min(1.0, share.hi), share.lo_open, share.hi_open)))
            elif what == "DENSITY":
                density = r.bounds()
            else:
                area = r.bounds()
            if r.peek() != "AND":
                break
            r.take()
    location, confidence = None, 0.95
    while r.peek():
        if r.take("WITHIN", "CONFIDENCE").upper() == "WITHIN":
            named = r.take(kind="text")
            if place is None:
                raise ValueError(f"no places are known, so not {named!r}")
            location = place(named)
        else:
            confidence = r.number()
    return source, RegionQuery(density, tuple(conditions), area, location, confidence, returns)
