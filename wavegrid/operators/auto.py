"""The engine's own choice: sizes of the grid, cost model, strategy, run."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wavegrid.functions.cost import Profile
from wavegrid.functions.stencil import StencilSpec
from wavegrid.operators import sweeps as S
from wavegrid.operators import waves as W
from wavegrid.plans.optimise import choose_strategy

#: Cell time of the diagonal kernel; start-up of a wave (one shuffle stage); time to move a value. Measured on 8 local cores; `measures.experiments.calibrate` measures them anew.
LOCAL = Profile("local", 9.7e-8, 0.35, 2e-8)


def execute(rows: DataFrame, spec: StencilSpec, steps: int, workers: int, profile: Profile = LOCAL, strategy: str = "auto") -> DataFrame:
    """Runs a grid (or a batch of equal grids: then one task a grid) by the named or by the cheapest strategy."""
    spark = rows.sparkSession
    size = rows.agg(F.max("i").alias("i"), F.max(F.size("vals")).alias("nj"), F.approx_count_distinct("grid_id").alias("grids")).first()
    if size.i is None or steps == 0:
        return rows
    ni, nj = size.i + 1, size.nj
    sk = si = sj = None
    if strategy == "auto":
        if size.grids >= workers:
            strategy = "serial"
        else:
            p = max(x for x in range(1, workers + 1) if steps % x == 0)
            best = choose_strategy(spark.createDataFrame([(ni, nj, steps, p)], "ni long, nj long, nk long, p long"), profile).first()
            strategy, sk, si, sj = best.strategy, best.sk, best.si, best.sj
    if strategy == "strips":
        return W.run_strips(rows, spec, steps, workers, ni)
    if strategy == "bands":
        return W.run_bands(rows, spec, steps, sk or 1, si or max(1, ni // workers), ni)
    if strategy == "plane":
        return W.run_tiles(rows, spec, steps, ni, nj, (1, -(-ni // workers), sj or nj), (0, 1, 0), (3, 1, 1))
    if strategy == "block":
        return W.run_tiles(rows, spec, steps, ni, nj, (sk or max(1, steps // 2), si or -(-ni // workers), sj or -(-nj // workers)))
    if strategy == "rows":
        return W.run_rows(rows, spec, steps, -(-ni // si) if si else 2 * workers, ni)
    return S.sweep_batch(rows, spec, steps)
