"""Discrete quantiles for each row by bounded recurrences in higher-order functions, as Spark SQL text.

Text is built once on the driver and parsed in one call, so a query's plan costs milliseconds and not thousands of calls.
"""

from __future__ import annotations


def let(value: str, name: str, body: str) -> str:
    """``body`` with ``value`` computed once for each row under a name, and written once in the plan."""
    return f"element_at(transform(array({value}), {name} -> {body}), 1)"


def _lowest(terms: str, start: str, step: str, low: str, high: str, last: str) -> str:
    """Counts at which the running sum of terms first reaches ``low`` and ``high``, as an array of two. ``step``: the next
    term from acc.pmf and k."""
    first = lambda t: f"CASE WHEN s0 >= {t} THEN 0 ELSE -1 END"
    state = f"named_struct('pmf', s0, 'cdf', s0, 'lo', {first(low)}, 'hi', {first(high)})"
    q = lambda name, t: f"CASE WHEN acc.{name} < 0 AND acc.cdf + pm >= {t} THEN k ELSE acc.{name} END"
    following = let(step, "pm", f"named_struct('pmf', pm, 'cdf', acc.cdf + pm, 'lo', {q('lo', low)}, 'hi', {q('hi', high)})")
    end = lambda name: f"CASE WHEN r.{name} < 0 THEN {last} ELSE r.{name} END"
    return let(start, "s0", f"aggregate({terms}, {state}, (acc, k) -> {following}, r -> array({end('lo')}, {end('hi')}))")


def binomial(n: str, p: str, low: str, high: str) -> str:
    """Central interval of a binomial count of up to 30 trials, as an array of two shares. Certain shares are points."""
    terms = "CASE WHEN c.n > 0 THEN sequence(1, c.n) ELSE cast(array() as array<int>) END"
    found = _lowest(terms, "pow(1D - c.p, cast(c.n as double))", "acc.pmf * (c.n - k + 1) / k * c.p / (1D - c.p)", low, high, "c.n")
    own = let(f"named_struct('n', cast(least({n}, 30) as int), 'p', least(greatest({p}, 1e-12D), 1D - 1e-12D))", "c", f"transform({found}, q -> q / c.n)")
    return f"CASE WHEN {p} <= 0 THEN array(0D, 0D) WHEN {p} >= 1 THEN array(1D, 1D) ELSE {own} END"


def poisson(n: str, lam: str, low: str, high: str) -> str:
    """Central interval of a Poisson count of mean below 5, as an array of two shares of n."""
    found = _lowest("sequence(1, 40)", f"exp(-{lam})", f"acc.pmf * {lam} / k", low, high, "40")
    return f"CASE WHEN {lam} <= 0 THEN array(0D, 0D) ELSE transform({found}, q -> least(cast(q as double), cast({n} as double)) / {n}) END"
