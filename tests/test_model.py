"""The cutoff model, specifications and the arithmetic of ideal runs."""

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from topsieve.functions.model import CutoffModel
from topsieve.functions.sizing import EveryKey, FixedWidth, MedianOnly, NoBuckets, PerGroup, PerRun, Tapered
from topsieve.functions.spec import FunctionalDependency, SortSpec, reduce_order
from topsieve.plans import analysis


@settings(max_examples=200, deadline=None)
@given(st.lists(st.integers(0, 50), min_size=1, max_size=200), st.integers(1, 40), st.integers(1, 7))
def test_cutoff_is_a_bound_that_only_tightens(keys, k, width):
    model, last = CutoffModel(k), None
    for at in range(0, len(keys) - width + 1, width):
        bucket = sorted(keys[at : at + width])
        model.add(bucket[-1], width)
        if model.cutoff is not None:
            assert sum(x <= model.cutoff for x in keys[: at + width]) >= k
            assert last is None or model.cutoff <= last
            assert model.covered >= k > model.covered - model.queue[0][1]
        last = model.cutoff


def test_walkthrough_of_three_runs():
    model = CutoffModel(8)
    for run in ([10, 70], [25, 60]):
        for boundary in run:
            model.add(boundary, 2)
    assert model.cutoff == 70
    model.add(5, 2)
    assert model.cutoff == 60
    model.add(12, 2)
    assert model.cutoff == 25 and model.eliminates(26) and not model.eliminates(25)


def test_pop_needs_exactly_k_rows_left():
    model = CutoffModel(4)
    for b in (1, 2, 3):
        model.add(b, 2)
    assert model.cutoff == 2 and model.covered == 4


def test_consolidation_keeps_cover_and_cutoff():
    model = CutoffModel(100, most_bytes=480)
    for i in range(200):
        model.add(1000 - i, 1)
    assert model.consolidations > 0 and model.covered >= 100 and model.cutoff <= 1000


def test_sizing():
    assert [PerRun(10).width(1000, n) for n in (0, 8, 9)] == [100, 100, 0]
    assert MedianOnly().width(1000, 0) == 500 and MedianOnly().width(1000, 1) == 0
    assert FixedWidth(7).width(10, 5) == 7 and EveryKey().width(9, 3) == 1 and NoBuckets().width(9, 0) == 0
    assert Tapered().width(1000, 0) > Tapered().width(1000, 5) >= 1
    assert PerGroup(5).width(4, 0) == 0


def test_functional_dependencies():
    by = SortSpec.of("a", "b desc", "c", "a")
    assert [k.expr for k in reduce_order(by, [FunctionalDependency.of("a", "b"), FunctionalDependency.of("a b", "c")]).keys] == ["a"]
    assert [k.expr for k in reduce_order(by, []).keys] == ["a", "b", "c"]


#: Published rows, runs and cutoffs.
GOLDEN = [
    (analysis.BUCKETS_GRID[1:], [62781, 39150, 34077, 31568, 30156, 29780, 29258], [66, 44, 39, 37, 35, 35, 35], [0.015625, 0.007373, 0.0063, 0.00567, 0.00532, 0.005162, 0.005014]),
    (analysis.OUTPUT_GRID, [14858, 34077, 62072, 109016, 218539, 200161, 198436], [20, 39, 67, 113, 222, 204, 202], [0.00245, 0.0063, 0.0126, 0.025, 0.06048, 0.050803, 0.050076]),
    (analysis.INPUT_MEDIAN_GRID, [6000, 7000, 9500, 14500, 24000, 32250, 41125, 53437, 62781, 72203, 85499, 94999, 104500, 116209, 125708], [6, 7, 10, 15, 25, 34, 44, 56, 66, 76, 90, 100, 110, 123, 133], [1, 1, 0.5, 0.5, 0.25, 0.125, 0.0625, 0.03125, 0.015625, 0.007812, 0.003425, 0.001773, 0.000903, 0.000244, 0.000122]),
    (analysis.INPUT_GRID, [5900, 6699, 8332, 11840, 16690, 20627, 24638, 30008, 34077, 38188, 43565, 47683, 51735, 57182, 61235], [6, 7, 9, 13, 19, 24, 28, 35, 39, 44, 50, 55, 60, 66, 71], [0.9, 0.8, 0.532978, 0.288, 0.116482, 0.06174, 0.0315, 0.0126, 0.0063, 0.003175, 0.00126, 0.000635, 0.000318, 0.000127, 0.000064]),
]


@pytest.mark.parametrize("grid,rows,runs,cutoffs", GOLDEN)
def test_published_tables(grid, rows, runs, cutoffs):
    for g, r, n, c in zip(grid, rows, runs, cutoffs, strict=True):
        got = analysis.summarise(*g)
        assert got[4] == n
        assert got[5] == pytest.approx(r, rel=1e-3)
        assert got[6] == pytest.approx(c, rel=2e-3, abs=6e-7)


def test_published_trace():
    got = analysis.runs(1_000_000, 5_000, 1_000, 10)
    assert [round(r["remaining"]) for r in got[6:10]] == [994_000, 992_889, 991_500, 989_833]
    assert got[38]["deciles"][:2] == pytest.approx([0.000964, 0.001927], rel=2e-3)
    assert analysis.runs(1_000_000, 5_000, 1_000, 20)[6]["cutoff_before"] == pytest.approx(0.85)
