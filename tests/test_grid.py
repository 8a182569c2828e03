"""Golden values of the worked example and formulas against brute force."""

from __future__ import annotations

import itertools

import pytest

from timeplane.domain import CLOSED, HALF_OPEN
from timeplane.grid import Grid, cell_coords, cell_number, cover_region, joinable, joinable_by_region, joinable_unequal

GOLDEN = {1: "1 3 6 10", 2: "2 3 5 6 9 10", 3: "1 2 3 5 6 9 10", 4: "4 5 6 8 9 10", 5: "2 3 4 5 6 8 9 10", 6: "1 2 3 4 5 6 8 9 10", 7: "7 8 9 10", 8: "4 5 6 7 8 9 10", 9: "2 3 4 5 6 7 8 9 10", 10: "1 2 3 4 5 6 7 8 9 10"}


def test_match_sets_of_four_strips():
    g = Grid(1, 3)
    assert (g.n, g.cell_count) == (4, 10)
    for k, said in GOLDEN.items():
        assert g.match_cells(k) == [int(x) for x in said.split()]
    assert sum(len(g.match_cells(k)) for k in GOLDEN) == 70
    assert g.now_cells() == [7, 8, 9, 10]


@pytest.mark.parametrize("n,pairs", [(2, 7), (4, 70), (5, 155), (10, 2035)])
def test_pair_counts(n, pairs):
    cells = Grid(1, n - 1).cells()
    assert sum(joinable(a, b) for a in cells for b in cells) == pairs


def test_ids_and_their_inverse():
    seen = [cell_number(*c) for c in Grid(1, 199).cells()]
    assert sorted(seen) == list(range(1, 200 * 201 // 2 + 1))
    for k in [*range(1, 5000), 2**53 - 1, 2**53, 2**53 + 1, 2**60 + 12345]:
        strip, col = cell_coords(k)
        assert 0 <= col < strip and cell_number(strip, col) == k


def spans(limit, instants):
    return [(a, b) for a in range(limit) for b in range(a if instants else a + 1, limit)]


@pytest.mark.parametrize("t", [1, 2, 3, 4, 7])
@pytest.mark.parametrize("closure", [CLOSED, HALF_OPEN])
def test_no_pair_is_lost(t, closure):
    g = Grid(t, 15, closure)
    rows = spans(16, closure == CLOSED)
    for (a, b), (c, d) in itertools.product(rows, rows):
        meet = (a <= d and b >= c) if closure == CLOSED else (a < d and b > c)
        if meet:
            assert joinable((g.strip_of(b), g.column_of(a)), (g.strip_of(d), g.column_of(c)))


def test_rounding_ends_up_loses_touching_rows_when_closed():
    lost = 0
    for (a, b), (c, d) in itertools.product(spans(16, False), repeat=2):
        if a <= d and b >= c and not joinable((-(-b // 3), a // 3), (-(-d // 3), c // 3)):
            lost += 1
    assert lost == 360


@pytest.mark.parametrize("t1,t2", [(a, b) for a in range(1, 6) for b in range(1, 6)])
def test_unequal_grids(t1, t2):
    one, two = Grid(t1, 11), Grid(t2, 11)
    for (a, b), (c, d) in itertools.product(spans(12, True), repeat=2):
        x, y = (one.strip_of(b), one.column_of(a)), (two.strip_of(d), two.column_of(c))
        if a <= d and b >= c:
            assert joinable_unequal(x, t1, y, t2)
    for x in one.cells():
        for y in two.cells():
            assert joinable_unequal(x, t1, y, t2) == joinable_by_region(x, t1, y, t2)


def test_cover_region_and_unequal_counts():
    assert cover_region((2, 1), 3, 4) == (0, 2, 0, 2)
    big, small = Grid(3, 11).cells(), Grid(4, 11).cells()
    assert (len(big), len(small)) == (10, 6)
    assert sum(joinable_unequal(x, 3, y, 4) for x in big for y in small) == 50


def test_sure_cells_always_meet():
    for t in (2, 3):
        g = Grid(t, 14)
        for (a, b), (c, d) in itertools.product(spans(15, True), repeat=2):
            x, y = (g.strip_of(b), g.column_of(a)), (g.strip_of(d), g.column_of(c))
            if y[0] - x[1] >= 2 and x[0] - y[1] >= 2:
                assert a < d and b > c
