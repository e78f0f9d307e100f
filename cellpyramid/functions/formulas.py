"""Formulas as SQL expression text that Spark SQL and DuckDB read alike: all of it runs inside code generation."""

from __future__ import annotations

import math
from statistics import NormalDist

from ..spec import INF, number

# Coefficients of a published rational approximation of the normal distribution in double precision.
_TOP = (3.52624965998911e-02, 0.700383064443688, 6.37396220353165, 33.912866078383, 112.079291497871, 221.213596169931, 220.206867912376)
_BOTTOM = (8.83883476483184e-02, 1.75566716318264, 16.064177579207, 86.7807322029461, 296.564248779674, 637.333633378831, 793.826512519948, 440.413735824752)


def _polynomial(coefficients: tuple[float, ...], x: str) -> str:
    out = number(coefficients[0])
    for c in coefficients[1:]:
        out = f"({out} * {x} + {number(c)})"
    return out


def upper_tail(x: str) -> str:
    """P(Z > x) for x >= 0."""
    near = f"exp(-{x} * {x} / 2e0) * {_polynomial(_TOP, x)} / {_polynomial(_BOTTOM, x)}"
    far = f"exp(-{x} * {x} / 2e0) / (({x} + 1e0 / ({x} + 2e0 / ({x} + 3e0 / ({x} + 4e0 / ({x} + 0.65e0))))) * 2.506628274631e0)"
    return f"(case when {x} > 37e0 then 0e0 when {x} < 7.07106781186547e0 then {near} else {far} end)"


def norm_cdf(x: str) -> str:
    """P(Z <= x); ``x`` is an expression without side effects, repeated in the text."""
    return f"(case when {x} > 0e0 then 1e0 - {upper_tail(f'abs({x})')} else {upper_tail(f'abs({x})')} end)"


def norm_ppf(p: float) -> float:
    return NormalDist().inv_cdf(p)


def text_of(x: float | str) -> str:
    """A number as a literal; a column's name as it is (its values may be infinite)."""
    return x if isinstance(x, str) else number(x)


def share_normal(m: str, s: str, a: float | str, b: float | str) -> str:
    """Share of a normal law in [a, b]; with s = 0 all of it lies at m. Both ends right of the mean: from the upper tails."""
    point = f"(case when {m} >= {text_of(a)} and {m} <= {text_of(b)} then 1e0 else 0e0 end)"
    za, zb = f"(({text_of(a)} - {m}) / {s})", f"(({text_of(b)} - {m}) / {s})"
    if a == -INF and b == INF:
        return "1e0"
    if a == -INF:
        law = norm_cdf(zb)
    elif b == INF:
        law = norm_cdf(f"(-{za})")
    else:
        law = f"(case when {za} > 0e0 then {norm_cdf(f'(-{za})')} - {norm_cdf(f'(-{zb})')} else {norm_cdf(zb)} - {norm_cdf(za)} end)"
    return f"(case when {s} > 0e0 then {law} else {point} end)"


def share_uniform(lo: str, hi: str, a: float | str, b: float | str) -> str:
    """Share of a uniform law over [lo, hi] in [a, b]."""
    inside = f"greatest(0e0, least({text_of(b)}, {hi}) - greatest({text_of(a)}, {lo})) / ({hi} - {lo})"
    return f"(case when {hi} > {lo} then {inside} when {lo} >= {text_of(a)} and {lo} <= {text_of(b)} then 1e0 else 0e0 end)"


def share_exponential(m: str, a: float | str, b: float | str) -> str:
    """Share of an exponential law of mean m, on values from 0, in [a, b]."""

    def tail(v: float | str) -> str:
        if isinstance(v, str):
            return f"(case when {v} <= 0e0 then 1e0 else exp(-{v} / {m}) end)"
        return "1e0" if v <= 0 else "0e0" if v == INF else f"exp(-{number(v)} / {m})"

    point = f"(case when {text_of(a)} <= 0e0 and {text_of(b)} >= 0e0 then 1e0 else 0e0 end)"
    return f"(case when {m} > 0e0 then {tail(a)} - {tail(b)} else {point} end)"


def gaussian(n: str, p: str, alpha: float) -> tuple[str, str]:
    """Normal approximation of the share's interval, kept within [0, 1]."""
    half = f"{number(norm_ppf(1 - alpha / 2))} * sqrt({p} * (1e0 - {p}) / {n})"
    return f"greatest(0e0, {p} - {half})", f"least(1e0, {p} + {half})"


def chebyshev(m: str, s: str, a: float | str, b: float | str, bound: str = "sound") -> tuple[str, str]:
    """Range of the share without a law. sound: the nearer end bounds the share from below; printed: the farther end does,
    which is not a bound; one_sided: for a half-line that does not hold the mean, the tighter one-sided inequality."""
    if bound not in ("sound", "printed", "one_sided"):
        raise ValueError(f"no bound named {bound}")
    square = lambda v: "0e0" if v in (INF, -INF) else f"({s} * {s} / (({text_of(v)} - {m}) * ({text_of(v)} - {m})))"
    ends = [v for v in (a, b) if v not in (INF, -INF)]
    if not ends:
        return "1e0", "1e0"
    if bound == "one_sided" and len(ends) == 1:
        outside = f"({s} * {s} / ({s} * {s} + ({text_of(ends[0])} - {m}) * ({text_of(ends[0])} - {m})))"
    else:
        outside = f"least(1e0, greatest({square(a)}, {square(b)}))"
    pick = "greatest" if bound == "printed" else "least"
    low = f"greatest(0e0, {pick}(1e0 - {square(a)}, 1e0 - {square(b)}))"
    at_end = " or ".join(f"{m} = {text_of(v)}" for v in ends)
    inside = f"{m} > {text_of(a)} and {m} < {text_of(b)}"
    return (
        f"(case when {at_end} then 0e0 when {inside} then {low} else 0e0 end)",
        f"(case when {at_end} then 1e0 when {inside} then 1e0 else {outside} end)",
    )


# ---------------------------------------------------------------------------------------------- driver scalars


def _lower_gamma(a: float, x: float) -> float:
    """Regularised lower incomplete gamma: the series below a + 1, the continued fraction above."""
    if x <= 0:
        return 0.0
    front = math.exp(a * math.log(x) - x - math.lgamma(a))
    if x < a + 1:
        term = total = 1 / a
        k = a
        while abs(term) > 1e-16 * abs(total):
            k += 1
            term *= x / k
            total += term
        return front * total
    tiny = 1e-300
    b = x + 1 - a
    c, d = 1 / tiny, 1 / b
    h = d
    for i in range(1, 1000):
        an = -i * (i - a)
        b += 2
        d = 1 / ((an * d + b) or tiny)
        c = (b + an / c) or tiny
        h *= d * c
        if abs(d * c - 1) < 1e-15:
            break
    return 1 - front * h


def chi2_cdf(x: float, df: int) -> float:
    return _lower_gamma(df / 2, x / 2)


def chi2_critical(df: int, level: float) -> float:
    """The value that a chi-square of ``df`` degrees exceeds with probability ``level``."""
    lo, hi = 0.0, df + 10.0
    while chi2_cdf(hi, df) < 1 - level:
        hi *= 2
    for _ in range(200):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if chi2_cdf(mid, df) < 1 - level else (lo, mid)
    return (lo + hi) / 2
