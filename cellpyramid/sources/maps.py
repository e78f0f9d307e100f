"""Point maps over the given tables, as one expression text for Spark SQL and DuckDB each.

Planted maps hash integer keys, so both engines place every point alike; natural maps take columns as they are.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from ..spec import AttrCondition, GridSpec, Interval, Place, RegionQuery

MASK = 4294967295
# Lower corners of the six planted clusters.
CLUSTERS = ((6, 6), (24, 10), (46, 6), (10, 40), (34, 34), (52, 50))
SIZES = (1256, 2503, 3910, 5213, 6256, 12512)


@dataclass(frozen=True)
class Dialect:
    spark: bool

    def mix(self, v: str, salt: int) -> str:
        """A 32-bit hash of a non-negative integer below 2**31."""
        h = f"((cast({v} as bigint) * 2654435761 + {salt * 40503}) & {MASK})"
        if self.spark:  # bound once in each step: the text stays short, and so does the generated code
            rounds = f"aggregate(array(73244475L, 73244475L), {h}, (h, c) -> (h ^ shiftright(h, 16)) * c & {MASK})"
            return f"aggregate(array(0), {rounds}, (h, c) -> h ^ shiftright(h, 16))"
        for _ in range(2):
            h = f"(({self.fold(h)} * 73244475) & {MASK})"
        return self.fold(h)

    def fold(self, h: str) -> str:
        return f"xor({h}, {h} >> 16)"

    def u(self, v: str, i: int) -> str:
        """Uniform in [0, 1)."""
        return f"({self.mix(v, i)} / 4294967296e0)"

    def z(self, v: str) -> str:
        """Nearly standard normal: twelve 16-bit halves less six."""
        halves = []
        for i in range(5, 11):
            h = self.mix(v, i)
            halves += [f"({h} & 65535)", f"shiftright({h}, 16)" if self.spark else f"({h} >> 16)"]
        return f"(({' + '.join(halves)}) / 65536e0 - 6e0)"

    def floor(self, x: str) -> str:
        return f"cast(floor({x}) as bigint)"

    def div(self, a: str, b: int) -> str:
        return f"({a} div {b})" if self.spark else f"({a} // {b})"


SPARK, DUCK = Dialect(True), Dialect(False)


def _ds(d: Dialect, kind: str) -> str:
    k = "event_id"
    hot = f"case when {d.u(k, 3)} < 0.3e0 then 'a' when {d.u(k, 3)} < 0.6e0 then 'b' else '-' end"
    place = lambda i: f"case g when 'a' then 8e0 + 14e0 * u{i} when 'b' then 40e0 + 14e0 * u{i} else 64e0 * u{i} end"
    inner = f"select {k} as oid, {hot} as g, {d.u(k, 1)} as u1, {d.u(k, 2)} as u2, {d.z(k)} as z from events where {k} is not null"
    spots = f"select oid, {place(1)} as x, {place(2)} as y, z from ({inner}) as t"
    if kind == "ds1":
        price = "450000e0 + 60000e0 * z"
    elif kind == "ds1b":
        price = "(case when x >= 40e0 and x < 54e0 and y >= 40e0 and y < 54e0 then 350000e0 else 450000e0 end) + 60000e0 * z"
    else:
        own = f"64 * {d.floor('x')} + {d.floor('y')}"
        price = f"300000e0 + 300000e0 * ({d.mix(own, 99)} / 4294967296e0) + 30000e0 * z"
    return f"select oid, x, y, {price} as price from ({spots}) as t"


def _houses(d: Dialect) -> str:
    inner = f"select o_orderkey as oid, o_orderdate, c_nationkey as nk, {d.u('o_orderkey', 1)} as u1, {d.u('o_orderkey', 2)} as u2, {d.u('o_orderkey', 3)} as u3, {d.z('o_orderkey')} as z from orders join customer on o_custkey = c_custkey"
    x, y = (f"case when u3 < 0.5e0 then 12.8e0 * {c} + 3.2e0 + 6.4e0 * u{i} else 12.8e0 * ({c} + u{i}) end" for c, i in (("(nk % 5)", 1), (d.div("nk", 5), 2)))
    days = "datediff(date '2001-12-31', cast(o_orderdate as date))" if d.spark else "date_diff('day', cast(o_orderdate as date), date '2001-12-31')"
    return f"select oid, {x} as x, {y} as y, (case when nk % 2 = 0 then 225000e0 else 400000e0 end) + 50000e0 * z as price, {days} / 365e0 as age, nk as place from ({inner}) as t"


def _clusters(d: Dialect, n: int | None = None) -> str:
    """Points of six planted clusters: a published size, or one for every order."""
    inner = f"select o_orderkey as oid, cast(floor({d.u('o_orderkey', 3)} / 0.15e0) as bigint) as j, {d.u('o_orderkey', 1)} as u1, {d.u('o_orderkey', 2)} as u2 from orders where {f'o_orderkey < {n}' if n else 'o_orderkey is not null'}"
    place = lambda i: " ".join([f"case j {' '.join(f'when {k} then {c[i - 1]}e0 + 6e0 * u{i}' for k, c in enumerate(CLUSTERS))}", f"else 64e0 * u{i} end"])
    return f"select oid, {place(1)} as x, {place(2)} as y from ({inner}) as t"


def _squares(d: Dialect, w: int) -> str:
    corner = lambda i: f"(20e0 + {d.mix(str(w), 20 + i)} / 4294967296e0)"
    return f"select o_orderkey as oid, {corner(1)} + {w}e0 * {d.u('o_orderkey', 1)} as x, {corner(2)} + {w}e0 * {d.u('o_orderkey', 2)} as y from orders"


def _lineitem(d: Dialect) -> str:
    days = "datediff(cast(l_shipdate as date), date '1995-01-01')" if d.spark else "date_diff('day', date '1995-01-01', cast(l_shipdate as date))"
    return f"select cast({days} as double) as x, cast(l_extendedprice as double) / 100e0 as y, cast(l_quantity as double) as quantity, cast(l_discount as double) as discount from lineitem"


def _events(d: Dialect) -> str:
    seconds = "(unix_micros(cast(ts as timestamp)) / 1000000e0 - 1704067200e0)" if d.spark else "(epoch_us(ts) / 1000000e0 - 1704067200e0)"
    return f"select event_id as oid, {seconds} / 3600e0 as x, cast(value as double) as y, cast(value as double) as value, event_type from events"


def _vectors(d: Dialect) -> str:
    at = lambda i: f"cast(element_at(embedding, {i}) as double)" if d.spark else f"cast(embedding[{i}] as double)"
    return f"select {at(1)} as x, {at(2)} as y, {at(3)} as z, {at(4)} as v from embeddings"


BUILDERS = {
    "ds1": lambda d: _ds(d, "ds1"), "ds1b": lambda d: _ds(d, "ds1b"), "ds2": lambda d: _ds(d, "ds2"), "houses": _houses,
    "lineitem": _lineitem, "events": _events, "vectors": _vectors, "clusters": _clusters, **{f"clusters{n}": (lambda d, n=n: _clusters(d, n)) for n in SIZES},
    **{f"squares{w}": (lambda d, w=w: _squares(d, w)) for w in range(3, 17)},
}
TABLES = {"ds1": ("events",), "ds1b": ("events",), "ds2": ("events",), "events": ("events",), "houses": ("orders", "customer"), "lineitem": ("lineitem",), "vectors": ("embeddings",)}


def points(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Points of a map as ``(oid, x, y, attributes...)``; only the columns that it needs are read."""
    import re

    tables = TABLES.get(name, ("orders",))
    text, frames = BUILDERS[name](SPARK), {}
    for t in tables:
        text = re.sub(rf"\b(from|join) {t}\b", rf"\1 {{{t}}}", text)
        frames[t] = spark.read.parquet(f"{sf_dir.rstrip('/')}/{t}.parquet")
    return spark.sql(text, **frames)


def points_sql(name: str) -> str:
    """The same map for DuckDB."""
    return BUILDERS[name](DUCK)


def square(levels: int, branch: int = 2) -> GridSpec:
    """The square of side 64 that holds the planted maps."""
    return GridSpec((0.0, 0.0), (64.0, 64.0), levels, branch)


def ds_levels(n: int) -> int:
    """Levels for the planted price maps: the published seven at 100,000 points, one fewer for each tenth."""
    return max(2, min(7, 2 + round(math.log10(max(10, n)))))


def example_query(n: int, c: float = 100.0, beta: float = 0.7, area: float = 100.0, confidence: float = 0.9, lo: float = 400_000.0, hi: float = math.inf) -> RegionQuery:
    """Regions of at least 100 houses a unit (at 100,000 houses), 70 % of them from 400,000 up, 100 units large."""
    return RegionQuery(Interval(c * n / 100_000), (AttrCondition("price", Interval(lo, hi), Interval(beta, 1.0)),), Interval(area), None, confidence)


def nation_tile(nation: int) -> Place:
    col, row = nation % 5, nation // 5
    return Place(f"nation:{nation}", (12.8 * col, 12.8 * row), (12.8 * (col + 1), 12.8 * (row + 1)))


def house_query(n: int, nation: int) -> RegionQuery:
    """Age range of regions in one nation with 70 % of prices between 150,000 and 300,000."""
    conditions = (AttrCondition("price", Interval(150_000.0, 300_000.0), Interval(0.7, 1.0)),)
    return RegionQuery(Interval(5.0 * n / 15_000), conditions, Interval(20.0), nation_tile(nation), 0.95, ("RANGE", "age"))


def eps_of(n: int, k: int = 4) -> float:
    """Neighbourhood radius that the planted clusters call for."""
    return math.sqrt(15 * 240 / (math.pi * n))
