import math
from statistics import NormalDist

import duckdb
import pytest

from cellpyramid.functions import formulas as f
from cellpyramid.operators import grid, guarantee, regions
from cellpyramid.plans import query_text
from cellpyramid.spec import GridSpec, Interval, Place, RegionQuery


def value(text):
    return duckdb.sql(f"select {text}").fetchall()[0][0]


@pytest.mark.parametrize("x", [-38.0, -8.5, -7.0, -3.1, -1.0, -1e-9, 0.0, 0.3, 1.96, 5.0, 7.2, 40.0])
def test_normal_distribution(x):
    assert value(f.norm_cdf(f"cast({x} as double)")) == pytest.approx(NormalDist().cdf(x), rel=1e-9, abs=1e-15)


def test_chi_square_critical_values():
    assert f.chi2_critical(5, 0.05) == pytest.approx(11.0705, abs=1e-4)
    assert f.chi2_critical(6, 0.05) == pytest.approx(12.5916, abs=1e-4)
    assert f.chi2_critical(1, 0.01) == pytest.approx(6.6349, abs=1e-4)


def test_shares():
    assert value(f.share_normal("0e0", "1e0", -1.0, 1.0)) == pytest.approx(0.682689, abs=1e-6)
    assert value(f.share_normal("5e0", "0e0", 5.0, math.inf)) == 1
    assert value(f.share_normal("0e0", "1e0", 9.0, 10.0)) == pytest.approx(NormalDist().cdf(-9) - NormalDist().cdf(-10), rel=1e-6)
    assert value(f.share_uniform("0e0", "10e0", 2.0, 7.0)) == 0.5
    assert value(f.share_exponential("2e0", 0.0, 2.0)) == pytest.approx(1 - math.exp(-1))


def test_chebyshev_cases():
    sound, printed = (tuple(map(value, f.chebyshev("1e0", "1e0", 0.9, 6.0, b))) for b in ("sound", "printed"))
    assert sound[0] == 0 and printed[0] == pytest.approx(0.96)  # the true share of an exponential law is 0.404
    assert tuple(map(value, f.chebyshev("2e0", "1e0", 2.0, 9.0))) == (0, 1)
    lo, hi = map(value, f.chebyshev("0e0", "1e0", 2.0, math.inf, "one_sided"))
    assert (lo, hi) == (0, pytest.approx(0.2))


def test_guarantee():
    assert [guarantee.smallest_width(a) for a in (1, 4, 10, 25, 50, 100, 400, 1000)] == [5, 6, 7, 8, 10, 13, 23, 34]
    side = guarantee.max_cell_side(10.0, 25.0)
    assert guarantee.must_return(10.0, side * 0.999, 25.0) and not guarantee.must_return(10.0, 10.0, 25.0)


def test_grid_helpers():
    assert grid.choose_levels(100_000, 24.4) == 7
    assert GridSpec((0.0, 0.0), (64.0, 64.0), 7).total_cells() == 5461
    assert len(grid.cells_in_reach(1.0, (1.0, 1.0))) == 5
    assert regions.reach(100.0, 1.0) == 1.0 and regions.reach(0.001, 1.0) > 17
    with pytest.raises(ValueError):
        GridSpec((0.0,), (1.0, 1.0), 3)


def test_query_text():
    name, q = query_text.parse("RANGE(age) OF REGIONS OF houses WHERE density >= 5 AND share(price IN [150000, 300000)) >= 0.7 AND area > 100 WITHIN 'here' CONFIDENCE 0.9", lambda n: Place(n, (0.0, 0.0), (1.0, 1.0)))
    assert name == "houses" and q.returns == ("RANGE", "age") and q.confidence == 0.9 and q.location.name == "here"
    assert q.conditions[0].within == Interval(150000.0, 300000.0, False, True) and q.area.lo_open
    assert query_text.parse("REGIONS OF m WHERE share(v IN (-inf, 3]) >= 0.5 AND density >= 1")[1].conditions[0].within.lo == -math.inf
    for bad in ("REGIONS", "REGIONS OF m WHERE density", "REGIONS OF m WHERE height >= 3", "REGIONS OF m WHERE density >= 1 !", "REGIONS OF m WITHIN 'x'"):
        with pytest.raises(ValueError):
            query_text.parse(bad)
    with pytest.raises(ValueError):
        RegionQuery(None, (), Interval(3.0)).validate(GridSpec((0.0, 0.0), (1.0, 1.0), 3))
