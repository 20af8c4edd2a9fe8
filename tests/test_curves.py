import pytest

from curvemesh.functions import curves, motifs
from curvemesh.spec import CurveSpec, UnsupportedSide, factorize

SIDES = [8, 16, 32, 25, 30, 40, 50, 60, 75, 80, 100, 120]


@pytest.mark.parametrize("side", SIDES)
@pytest.mark.parametrize("order", ["2first", "5first"])
def test_unit_steps_and_ends(side, order):
    """Walk the curve by the decode tables: every step is one cell, from corner to corner, no cell twice."""
    spec, cells = CurveSpec.of(side, order), []
    tables = {k: motifs.decode_table(k) for k in spec.factors}
    for pos in range(side * side):
        x = y = state = 0
        left = side * side
        for k in spec.factors:
            left //= k * k
            cell, state = divmod(tables[k][state * k * k + pos // left % (k * k)], 8)
            x, y = x * k + cell // k, y * k + cell % k
        cells.append((x, y))
    assert len(set(cells)) == side * side and cells[0] == (0, 0) and cells[-1] == (side - 1, 0)
    assert all(abs(a[0] - b[0]) + abs(a[1] - b[1]) == 1 for a, b in zip(cells, cells[1:]))


def test_audit_and_outside(spark):
    assert {r.violations for r in curves.curve_audit(spark, CurveSpec.of(60)).collect()} == {0}
    df = spark.createDataFrame([(-1, 0), (0, 8), (None, 1), (0, 0)], "x int, y int")
    assert [r.curve_key for r in curves.with_curve_key(df, CurveSpec.of(8)).collect()] == [None, None, None, 0]


def test_sides():
    assert factorize(240) == (4, 1, 1) and factorize(1) == (0, 0, 0)
    for bad in (7, 0, 14):
        with pytest.raises(UnsupportedSide):
            factorize(bad)
    with pytest.raises(UnsupportedSide):
        CurveSpec.of(12, (2, 3))


def test_ranges_cover_exactly_or_more():
    spec = CurveSpec.of(60)
    exact = curves.curve_ranges(spec, 3, 5, 20, 31, 10**6)
    assert sum(b - a for a, b in exact) == 17 * 26
    few = curves.curve_ranges(spec, 3, 5, 20, 31, 4)
    assert len(few) <= 4 and all(any(a <= lo and hi <= b for a, b in few) for lo, hi in exact)
