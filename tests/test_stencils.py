import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from wavegrid.functions.stencil import FIVE_INPLACE, NINE_INPLACE, NINE_SNAPSHOT, BandState, over_relaxed, sweep, sweep_plain, sweep_tiled

SPECS = (NINE_INPLACE, FIVE_INPLACE, NINE_SNAPSHOT, over_relaxed(NINE_INPLACE, 1.25))


@pytest.mark.parametrize("spec", SPECS, ids=lambda s: s.name)
@pytest.mark.parametrize("shape", [(1, 1), (2, 2), (3, 3), (3, 9), (9, 3), (12, 7)])
@pytest.mark.parametrize("steps", [0, 1, 4])
def test_diagonal_kernel_is_the_plain_loop(spec, shape, steps):
    grid = np.random.default_rng(0).random(shape)
    assert (sweep(spec, grid, steps) == sweep_plain(spec, grid, steps)).all()


@settings(max_examples=40, deadline=None)
@given(st.integers(1, 14), st.integers(1, 9), st.integers(1, 6), st.integers(1, 4), st.integers(1, 5))
def test_bands_in_any_chunks(ni, nj, steps, depth, chunk):
    grid = np.random.default_rng(ni * 100 + nj).random((ni, nj))
    rows = grid
    for b in range(0, steps, depth):
        band = BandState(NINE_INPLACE, min(depth, steps - b))
        rows = np.vstack([band.push(rows[a : a + chunk], final=a + chunk >= ni) for a in range(0, ni, chunk)])
    assert (rows == sweep_plain(NINE_INPLACE, grid, steps)).all()


@pytest.mark.parametrize("tile", [(4, 5, 1), (3, 4, 2), (50, 50, 9)])
def test_inner_tiles_change_nothing(tile):
    grid = np.random.default_rng(1).random((11, 13))
    assert (sweep_tiled(NINE_INPLACE, grid, 5, *tile) == sweep_plain(NINE_INPLACE, grid, 5)).all()


def test_constant_grid_stays():
    grid = np.full((6, 6), 3.25)
    assert (sweep(NINE_INPLACE, grid, 7) == grid).all()
