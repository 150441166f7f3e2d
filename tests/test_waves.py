import numpy as np
import pytest

from wavegrid.functions.stencil import NINE_INPLACE, NINE_SNAPSHOT, sweep_plain
from wavegrid.operators import sweeps as S
from wavegrid.operators import waves as W
from wavegrid.operators.auto import execute

NI, NJ = 11, 8
GRID = np.random.default_rng(0).random((NI, NJ))


def rows(spark):
    return spark.createDataFrame([("a", i, GRID[i].tolist()) for i in range(NI)], S.ROWS)


def values(df):
    return np.array(df.toPandas().sort_values("i").vals.tolist())


PLANS = {
    "strips": lambda r, k: W.run_strips(r, NINE_INPLACE, k, 2, NI),
    "strips_one_row_each": lambda r, k: W.run_strips(r, NINE_INPLACE, k, 8, NI),
    "two_phase": lambda r, k: W.run_strips_two_phase(r, NINE_INPLACE, k, 3, NI),
    "step_rows": lambda r, k: W.run_rows(r, NINE_INPLACE, k, 3, NI),
    "bands": lambda r, k: W.run_bands(r, NINE_INPLACE, k, 2, 3, NI),
    "bands_narrow": lambda r, k: W.run_bands(r, NINE_INPLACE, k, 3, 1, NI),
    "plane": lambda r, k: W.run_tiles(r, NINE_INPLACE, k, NI, NJ, (1, 4, 6), (0, 1, 0), (3, 1, 1)),
    "block": lambda r, k: W.run_tiles(r, NINE_INPLACE, k, NI, NJ, (2, 5, 9)),
    "native": lambda r, k: S.inplace_native(r, NINE_INPLACE, k, NI, NJ),
    "fused": lambda r, k: S.sweep_bands_fused(r, NINE_INPLACE, k, 2),
    "auto": lambda r, k: execute(r, NINE_INPLACE, k, 4),
}


@pytest.mark.parametrize("name", PLANS)
def test_every_plan_gives_the_same_bits(spark, name):
    assert (values(PLANS[name](rows(spark), 3)) == sweep_plain(NINE_INPLACE, GRID, 3)).all()


def test_snapshot_forms(spark):
    want = sweep_plain(NINE_SNAPSHOT, GRID, 2)
    assert (values(S.snapshot_window(rows(spark), NINE_SNAPSHOT, 2, NJ)) == want).all()
    assert (values(S.cells_to_rows(S.snapshot_join(S.rows_to_cells(rows(spark)), NINE_SNAPSHOT, 2, NI, NJ))) == want).all()


def test_a_waves_shuffle_does_not_grow_with_the_grid(spark):
    from wavegrid.measures.experiments import stage_counts
    from wavegrid.sources.grids import synthetic_rows

    each = []
    for ni in (32, 128):
        waves = 2 + ni // 8 - 1
        found = stage_counts(spark, lambda ni=ni: W.run_bands(synthetic_rows(spark, ni, 64), NINE_INPLACE, 4, 2, 8, ni, cut=2))
        each.append((found["shuffle_bytes"] - ni * 64 * 8) / waves)  # the rows themselves are gathered to slabs once
    assert each[1] < 1.5 * each[0]


def test_iterating_a_wave_plan(spark):
    _, steps, change = S.iterate_until(rows(spark), lambda r: W.run_strips(r, NINE_INPLACE, 1, 2, NI), 0.05, 6)
    grids = [sweep_plain(NINE_INPLACE, GRID, k) for k in range(steps + 1)]
    changes = [float(np.abs(b - a).max()) for a, b in zip(grids, grids[1:])]
    assert change == changes[-1] and all(x > 0.05 for x in changes[:-1]) and (changes[-1] <= 0.05 or steps == 6)
