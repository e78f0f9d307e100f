"""DuckDB text for the twins of the registered queries. Written for the 1/100 scale, where the registry is compared."""

from __future__ import annotations

from ..functions import formulas
from ..operators import label
from ..operators.grid import key_sql
from ..sources.maps import points_sql
from ..spec import AttrCondition, BuildOptions, GridSpec, Interval, RegionQuery, number

#: Rows of events and orders at that scale.
EVENTS, ORDERS = 10_000, 15_000


def with_(*ctes: str, recursive: bool = False) -> str:
    return f"WITH {'RECURSIVE ' if recursive else ''}" + ",\n".join(ctes) + "\n"


def pts(name: str) -> str:
    return f"pts AS ({points_sql(name)})"


def index(spec: GridSpec, level: int | None = None) -> str:
    across = spec.across(level)
    return ", ".join(
        f"cast(least(greatest(floor(({d} - {number(low)}) / {number(side / across)}), 0), {across - 1}) as bigint) AS i{d}" for d, low, side in zip(spec.dims, spec.low, spec.side)
    )


def inside(spec: GridSpec) -> str:
    return " and ".join(f"{d} >= {number(low)} and {d} <= {number(low + side)}" for d, low, side in zip(spec.dims, spec.low, spec.side))


def cells(spec: GridSpec, level: int | None = None, source: str = "pts", extra: str = "*") -> str:
    """Points with their cell."""
    return f"(SELECT {extra}, {index(spec, level)} FROM {source} WHERE {inside(spec)})"


def stats(attr: str) -> str:
    return f"count({attr}) AS n, avg({attr}) AS m, stddev_pop({attr}) AS s, min({attr}) AS lo, max({attr}) AS hi"


def levels(spec: GridSpec, attr: str, fit: str = "NORMAL", o: BuildOptions = BuildOptions()) -> list[str]:
    """CTEs b1..bL of (ix, iy, n, m, s, lo, hi, fit) and pyr of all levels with the struct a_<attr>; parents from children."""
    top, out = spec.levels, []
    out.append(f"b{top} AS (SELECT ix, iy, {stats(attr)}, '{fit}' AS fit FROM {cells(spec)} GROUP BY ix, iy)")
    for k in range(top - 1, 0, -1):
        out.append(f"c{k} AS (SELECT ix // {spec.branch} AS px, iy // {spec.branch} AS py, * FROM b{k + 1})")
        out.append(f"m{k} AS (SELECT px, py, sum(n) AS pn, sum(n * m) / sum(n) AS pm, {', '.join(f'sum(CASE WHEN fit = {chr(39)}{law}{chr(39)} THEN n ELSE 0 END) AS w{i}' for i, law in enumerate(('NORMAL', 'UNIFORM', 'EXPONENTIAL', 'NONE')))} FROM c{k} GROUP BY px, py)")
        out.append(f"s{k} AS (SELECT px, py, any_value(pn) AS pn, any_value(pm) AS pm, sqrt(sum(n * (s * s + (m - pm) * (m - pm))) / sum(n)) AS ps, min(lo) AS plo, max(hi) AS phi, "
                   f"any_value(CASE WHEN w0 >= greatest(w1, w2, w3) THEN 'NORMAL' WHEN w1 >= greatest(w2, w3) THEN 'UNIFORM' WHEN w2 >= w3 THEN 'EXPONENTIAL' ELSE 'NONE' END) AS dom FROM c{k} JOIN m{k} USING (px, py) GROUP BY px, py)")  # fmt: skip
        far = f"abs(m - pm) > {number(o.mean_tol)} * ps or abs(s - ps) > {number(o.sd_tol)} * ps"
        out.append(f"b{k} AS (SELECT px AS ix, py AS iy, cast(any_value(pn) as bigint) AS n, any_value(pm) AS m, any_value(ps) AS s, any_value(plo) AS lo, any_value(phi) AS hi, "
                   f"CASE WHEN any_value(dom) <> 'NONE' and (CASE WHEN bool_or({far}) THEN any_value(pn) ELSE sum(CASE WHEN fit <> dom THEN n ELSE 0 END) END) / any_value(pn) <= {number(o.conflict_limit)} THEN any_value(dom) ELSE 'NONE' END AS fit "
                   f"FROM c{k} JOIN s{k} USING (px, py) GROUP BY px, py)")  # fmt: skip
    union = " UNION ALL ".join(f"SELECT {k} AS level, * FROM b{k}" for k in range(1, top + 1))
    out.append(f"pyr AS (SELECT level, ix, iy, n, {{'n': n, 'm': m, 's': s, 'min': lo, 'max': hi, 'fit': fit}} AS a_{attr} FROM ({union}))")
    return out


def intervals(attr: str, within: Interval, alpha: float, source: str = "pyr", bound: str = "sound", law: bool = True) -> list[str]:
    """CTE iv: (level, ix, iy, n, p1, p2) with the discrete quantiles from log-gamma sums."""
    a, texts = f"a_{attr}", label.share_texts(attr, within)
    lo, hi = formulas.chebyshev(f"{a}.m", f"{a}.s", within.lo, within.hi, bound)
    half = f"{number(formulas.norm_ppf(1 - alpha / 2))} * sqrt(p * (1e0 - p) / n)"
    if not law:
        return [f"iv AS (SELECT level, ix, iy, n, {lo} AS p1, {hi} AS p2 FROM {source})"]
    return [
        f"sh AS (SELECT level, ix, iy, {a}.n AS n, {a}.fit AS fit, CASE {a}.fit WHEN 'NORMAL' THEN {texts['NORMAL']} WHEN 'UNIFORM' THEN {texts['UNIFORM']} WHEN 'EXPONENTIAL' THEN {texts['EXPONENTIAL']} END AS p, {lo} AS f1, {hi} AS f2 FROM {source})",
        "kind AS (SELECT *, CASE WHEN fit = 'NONE' THEN 'free' WHEN n <= 30 THEN 'binomial' WHEN n * p < 5 THEN 'poisson' WHEN n * (1 - p) < 5 THEN 'complement' ELSE 'gauss' END AS way, least(greatest(p, 1e-12), 1 - 1e-12) AS pc FROM sh)",
        "terms AS (SELECT level, ix, iy, k, CASE way WHEN 'binomial' THEN exp(lgamma(n + 1) - lgamma(k + 1) - lgamma(n - k + 1) + k * ln(pc) + (n - k) * ln(1 - pc)) "
        "ELSE exp(-lam + k * ln(lam) - lgamma(k + 1)) END AS pmf FROM (SELECT *, greatest(1e-300, CASE way WHEN 'poisson' THEN n * p ELSE n * (1 - p) END) AS lam FROM kind WHERE way IN ('binomial', 'poisson', 'complement')), generate_series(0, 40) AS g(k) WHERE way <> 'binomial' OR k <= n)",
        f"quant AS (SELECT level, ix, iy, coalesce(min(k) FILTER (WHERE cdf >= {number(alpha / 2)}), max(k)) AS q1, coalesce(min(k) FILTER (WHERE cdf >= {number(1 - alpha / 2)}), max(k)) AS q2 FROM (SELECT *, sum(pmf) OVER (PARTITION BY level, ix, iy ORDER BY k) AS cdf FROM terms) GROUP BY level, ix, iy)",
        f"iv AS (SELECT level, ix, iy, n, "
        f"CASE way WHEN 'free' THEN f1 WHEN 'gauss' THEN greatest(0e0, p - {half}) WHEN 'binomial' THEN CASE WHEN p <= 0 THEN 0e0 WHEN p >= 1 THEN 1e0 ELSE q1 / n END WHEN 'poisson' THEN CASE WHEN n * p <= 0 THEN 0e0 ELSE least(q1, n) / n END ELSE CASE WHEN n * (1 - p) <= 0 THEN 1e0 ELSE 1 - least(q2, n) / n END END AS p1, "
        f"CASE way WHEN 'free' THEN f2 WHEN 'gauss' THEN least(1e0, p + {half}) WHEN 'binomial' THEN CASE WHEN p <= 0 THEN 0e0 WHEN p >= 1 THEN 1e0 ELSE q2 / n END WHEN 'poisson' THEN CASE WHEN n * p <= 0 THEN 0e0 ELSE least(q2, n) / n END ELSE CASE WHEN n * (1 - p) <= 0 THEN 1e0 ELSE 1 - least(q1, n) / n END END AS p2 "
        f"FROM kind LEFT JOIN quant USING (level, ix, iy))",
    ]


def descent(spec: GridSpec, need: float, start: int = 1) -> list[str]:
    """CTEs lab (labels), vis (cells with all ancestors from ``start`` live) and live (live visited bottom cells)."""
    up = f"a.ix = b.ix // cast(pow({spec.branch}, b.level - a.level) as bigint) and a.iy = b.iy // cast(pow({spec.branch}, b.level - a.level) as bigint)"
    return [
        f"lab AS (SELECT *, p2 * n >= {number(need)} AS live FROM iv)",
        f"vis AS (SELECT * FROM lab b WHERE level >= {start} and NOT EXISTS (SELECT 1 FROM lab a WHERE a.level >= {start} and a.level < b.level and NOT a.live and {up}))",
        f"live AS (SELECT ix, iy, n, {key_sql(spec)} AS cell FROM vis WHERE level = {spec.levels} and live)",
    ]


def closure(nodes: str) -> str:
    """CTE closure (recursive): every cell a of ``nodes`` with the smallest cell b that it reaches over adj(a, b); labels
    spread from cell to cell, and only the least is kept for each."""
    return f"closure(a, b) USING KEY (a) AS (SELECT cell, cell FROM {nodes} UNION SELECT j.b, min(c.b) FROM closure c JOIN adj j ON c.a = j.a JOIN recurring.closure o ON o.a = j.b WHERE c.b < o.b GROUP BY j.b)"


def components(source: str = "live", contiguity: str = "edge") -> list[str]:
    """CTE reg (recursive): source with region_id, the smallest key of its component."""
    near = "abs(p.ix - q.ix) + abs(p.iy - q.iy) = 1" if contiguity == "edge" else "greatest(abs(p.ix - q.ix), abs(p.iy - q.iy)) = 1"
    return [
        f"adj AS (SELECT p.cell AS a, q.cell AS b FROM {source} p JOIN {source} q ON {near})",
        closure(source),
        f"reg AS (SELECT s.*, r.b AS region_id FROM {source} s JOIN closure r ON s.cell = r.a)",
    ]


def region_rows(spec: GridSpec, q: RegionQuery, source: str = "reg") -> str:
    """Region rows of enough cells, as regions.summarise gives them, rounded."""
    import math

    need = math.ceil(q.area.lo / spec.area - 1e-9) if q.area else 0
    w, h = spec.cell_side
    return (
        f"SELECT region_id, count(*) AS n_cells, count(*) * {number(spec.area)} AS area, cast(sum(n) as bigint) AS n, round(sum(n) / (count(*) * {number(spec.area)}), 6) AS density, "
        f"{number(spec.low[0])} + min(ix) * {number(w)} AS x_lo, {number(spec.low[1])} + min(iy) * {number(h)} AS y_lo, {number(spec.low[0])} + (max(ix) + 1) * {number(w)} AS x_hi, {number(spec.low[1])} + (max(iy) + 1) * {number(h)} AS y_hi "
        f"FROM {source} GROUP BY region_id HAVING count(*) >= {need}"
    )


def truth(spec: GridSpec, q: RegionQuery) -> str:
    """CTE true_cells: bottom cells that meet density and the one share exactly."""
    c: AttrCondition = q.conditions[0]
    return (
        f"true_cells AS (SELECT ix, iy, count(*) AS n, {key_sql(spec)} AS cell FROM {cells(spec)} GROUP BY ix, iy HAVING count(*) / {number(spec.area)} >= {number(q.density.lo)} "
        f"and count(*) FILTER (WHERE {c.within.holds(c.attr)}) / count({c.attr}) BETWEEN {number(c.percent.lo)} and {number(c.percent.hi)})"
    )
