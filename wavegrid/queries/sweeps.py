"""Queries: grids, sweeps and wave plans, with the SQL that gives the same cells."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from wavegrid.functions.stencil import FIVE_INPLACE, NINE_INPLACE, NINE_SNAPSHOT, StencilSpec, over_relaxed
from wavegrid.operators import sweeps as S
from wavegrid.operators import waves as W
from wavegrid.operators.auto import execute
from wavegrid.shared import durable, shared_dir
from wavegrid.sources import grids as G

SIZE = {"g1": (30, 24), "g4": (50, 11), "g5": (50, 25)}


def _num(x: float) -> str:
    return f"{x!r}::double"


def _terms(spec: StencilSpec, up: str, mid: str, down: str, row: str, at: str) -> str:
    """The new value of 1-based cell `at`; `row` is the new row so far."""
    src = {(-1): up, 0: mid, 1: down}
    parts = []
    for di, dj, w, fresh in spec.points:
        base = row if fresh and di == 0 else src[di]
        parts.append(f"{_num(w)} * {base}[{at} + {dj}]")
    total = parts[0]
    for p in parts[1:]:
        total = f"({total} + {p})"
    return total if spec.omega == 1.0 else f"({_num(1 - spec.omega)} * {mid}[{at}] + {_num(spec.omega)} * {total})"


def inplace_sql(cells_sql: str, spec: StencilSpec, steps: int, ni: int, nj: int) -> str:
    """One recursion replaces one row of the grid; the fold's accumulator is the new row so far."""
    new = f"list_reduce(list_transform(range(2, {nj}), lambda x: [x::double]), lambda acc, x: list_append(acc, {_terms(spec, 'g[i - 1]', 'g[i]', 'g[i + 1]', 'acc', 'x[1]::int')}), [g[i][1]])"
    return f"""
WITH RECURSIVE cells AS ({cells_sql}), rws AS (SELECT grid_id, i, list(v ORDER BY j) AS r FROM cells GROUP BY grid_id, i),
g0 AS (SELECT grid_id, list(r ORDER BY i) AS g FROM rws GROUP BY grid_id),
sw(grid_id, s, g) AS (
  SELECT grid_id, 0, g FROM g0
  UNION ALL
  SELECT grid_id, s + 1, list_concat(g[1:i - 1], [list_append({new}, g[i][{nj}])], g[i + 1:{ni}])
  FROM (SELECT grid_id, s, g, (s % {ni - 2}) + 2 AS i FROM sw WHERE s < {steps * (ni - 2)}) q),
done AS (SELECT grid_id, g FROM sw WHERE s = {steps * (ni - 2)})
SELECT grid_id, (i - 1)::bigint AS i, (j - 1)::bigint AS j, g[i][j] AS v
FROM done, (SELECT unnest(range(1, {ni + 1})) AS i) a, (SELECT unnest(range(1, {nj + 1})) AS j) b
"""


def _step_sql(spec: StencilSpec, ni: int, nj: int) -> str:
    """The whole grid g (a list of rows) a step on."""
    if not spec.in_place:
        cell = _terms(spec, "g[i - 1]", "g[i]", "g[i + 1]", "g[i]", "j")
        return f"list_transform(range(1, {ni + 1}), lambda i: list_transform(range(1, {nj + 1}), lambda j: CASE WHEN i IN (1, {ni}) OR j IN (1, {nj}) THEN g[i][j] ELSE {cell} END))"
    i = "ii[1][1]::int"
    line = f"list_reduce(list_transform(range(2, {nj}), lambda x: [x::double]), lambda acc, x: list_append(acc, {_terms(spec, f'done[{i} - 1]', f'g[{i}]', f'g[{i} + 1]', 'acc', 'x[1]::int')}), [g[{i}][1]])"
    rows = f"list_reduce(list_transform(range(2, {ni}), lambda r: [[r::double]]), lambda done, ii: list_append(done, list_append({line}, g[{i}][{nj}])), [g[1]])"
    return f"list_append({rows}, g[{ni}])"


def whole_steps_sql(cells_sql: str, spec: StencilSpec, steps: int, ni: int, nj: int) -> str:
    """As inplace_sql, a recursion a step: for batches of many rows."""
    return f"""
WITH RECURSIVE cells AS ({cells_sql}), rws AS (SELECT grid_id, i, list(v ORDER BY j) AS r FROM cells GROUP BY grid_id, i),
sw(grid_id, s, g) AS (
  SELECT grid_id, 0, list(r ORDER BY i) FROM rws GROUP BY grid_id
  UNION ALL
  SELECT grid_id, s + 1, {_step_sql(spec, ni, nj)} FROM sw WHERE s < {steps})
SELECT grid_id, (i - 1)::bigint AS i, (j - 1)::bigint AS j, g[i][j] AS v
FROM sw, (SELECT unnest(range(1, {ni + 1})) AS i) a, (SELECT unnest(range(1, {nj + 1})) AS j) b WHERE s = {steps}
"""


def tolerance_sql(cells_sql: str, spec: StencilSpec, tolerance: float, limit: int, ni: int, nj: int) -> str:
    """Steps until no cell changes by more than the tolerance: each recursion is a whole step, with the largest change of it."""
    return f"""
WITH RECURSIVE cells AS ({cells_sql}), rws AS (SELECT grid_id, i, list(v ORDER BY j) AS r FROM cells GROUP BY grid_id, i),
sw(grid_id, steps, change, g) AS (
  SELECT grid_id, 0::bigint, 1e308::double, list(r ORDER BY i) FROM rws GROUP BY grid_id
  UNION ALL
  SELECT grid_id, steps + 1, list_max(list_transform(range(1, {ni + 1}), lambda i: list_max(list_transform(range(1, {nj + 1}), lambda j: abs(n[i][j] - g[i][j]))))), n
  FROM (SELECT grid_id, steps, g, {_step_sql(spec, ni, nj)} AS n FROM sw WHERE steps < {limit} AND change > {tolerance}) q)
SELECT grid_id, max(steps) AS steps FROM sw GROUP BY grid_id
"""


def snapshot_sql(cells_sql: str, spec: StencilSpec, steps: int, ni: int, nj: int) -> str:
    sql = f"SELECT grid_id, i, j, v FROM ({cells_sql}) c0"
    for _ in range(steps):
        joins, total = "", None
        for n, (di, dj, w, _) in enumerate(spec.points):
            joins += f" LEFT JOIN p AS t{n} ON t{n}.grid_id = o.grid_id AND t{n}.i = o.i + {di} AND t{n}.j = o.j + {dj}"
            total = f"{_num(w)} * t{n}.v" if total is None else f"({total} + {_num(w)} * t{n}.v)"
        sql = f"WITH p AS ({sql}) SELECT o.grid_id, o.i, o.j, CASE WHEN o.i BETWEEN 1 AND {ni - 2} AND o.j BETWEEN 1 AND {nj - 2} THEN {total} ELSE o.v END AS v FROM p AS o{joins}"
    return sql


def queries() -> tuple[dict, dict]:
    q: dict = {}
    o: dict = {}
    for name, g in G.GRIDS.items():
        q[f"grid_{name}"] = lambda spark, d, name=name: G.grid_cells(spark, d, name)
        o[f"grid_{name}"] = g.dense_sql()
    dense = {n: G.GRIDS[n].dense_sql() for n in SIZE}
    q["grid_g6_embeddings"] = lambda s, d: G.embedding_cells(s.read.parquet(f"{d}/embeddings.parquet"))
    o["grid_g6_embeddings"] = "SELECT 'all' AS grid_id, vec_id AS i, (j - 1)::bigint AS j, embedding[j]::double AS v FROM embeddings, (SELECT unnest(range(1, 65)) AS j) a"
    q["grid_g10_synthetic_64"] = lambda s, d: G.synthetic_cells(s, 64, 64)
    o["grid_g10_synthetic_64"] = G.synthetic_sql(64, 64)
    az = "abcdefghijklmnopqrstuvwxyz"
    for name, (t, key, text, alphabet, share) in {"g11_doc_letters": ("documents", "doc_id", "text", az, True), "g13a_page_digits": ("pages", "page_id", "html", "0123456789", False), "g13b_benchmark_letters": ("benchmark", "item_id", "text", az, False)}.items():
        q[f"grid_{name}"] = lambda s, d, t=t, key=key, text=text, alphabet=alphabet, share=share: G.letter_cells(s.read.parquet(f"{d}/{t}.parquet"), key, text, alphabet, share)
        o[f"grid_{name}"] = G.letter_sql(t, key, text, alphabet, share)
    q["grid_rows_roundtrip"] = lambda s, d: S.rows_to_cells(G.grid_rows(s, d, "g4"))
    o["grid_rows_roundtrip"] = dense["g4"]
    q["axis_dictionary_brand"] = lambda s, d: G.axis_dictionary(s.read.parquet(f"{d}/part.parquet"), "p_brand")
    o["axis_dictionary_brand"] = "SELECT value, dense_rank() OVER (ORDER BY value) - 1 AS idx FROM (SELECT DISTINCT p_brand AS value FROM part)"
    for mode in ("fixed", "zero", "replicate", "periodic"):
        q[f"rim_{mode}_g4"] = lambda s, d, mode=mode: G.boundary_rim(G.grid_cells(s, d, "g4"), 50, 11, mode)
        if mode == "fixed":
            o["rim_fixed_g4"] = dense["g4"]
            continue
        a, b = ("(i + 50) % 50", "(j + 11) % 11") if mode == "periodic" else ("greatest(0, least(49, i))", "greatest(0, least(10, j))")
        v = "CASE WHEN i < 0 OR i > 49 OR j < 0 OR j > 10 THEN 0.0 ELSE v END" if mode == "zero" else "v"
        o[f"rim_{mode}_g4"] = f"WITH c AS ({dense['g4']}), x AS (SELECT i, j, {a} AS a, {b} AS b FROM (SELECT unnest(range(-1, 51)) AS i) p, (SELECT unnest(range(-1, 12)) AS j) r) SELECT c.grid_id, (x.i + 1)::bigint AS i, (x.j + 1)::bigint AS j, {v.replace('i ', 'x.i ').replace('j ', 'x.j ').replace('ELSE v', 'ELSE c.v') if mode == 'zero' else 'c.v'} AS v FROM x JOIN c ON c.i = x.a AND c.j = x.b"

    relaxed = over_relaxed(NINE_INPLACE, 1.25)
    plans = {
        "inplace_g1_k8": ("g1", NINE_INPLACE, 8, lambda r, sp, k, ni, nj: S.sweep_reference(r, sp, k)),
        "inplace_g4_k16": ("g4", NINE_INPLACE, 16, lambda r, sp, k, ni, nj: S.sweep_reference(r, sp, k)),
        "inplace_g5_k24": ("g5", NINE_INPLACE, 24, lambda r, sp, k, ni, nj: S.sweep_reference(r, sp, k)),
        "inplace_native_g1_k8": ("g1", NINE_INPLACE, 8, lambda r, sp, k, ni, nj: S.inplace_native(r, sp, k, ni, nj)),
        "inplace_over_relaxed_g4": ("g4", relaxed, 4, lambda r, sp, k, ni, nj: S.sweep_reference(r, sp, k)),
        "inplace_five_point_g1": ("g1", FIVE_INPLACE, 8, lambda r, sp, k, ni, nj: S.sweep_reference(r, sp, k)),
        "block_step_g4": ("g4", NINE_INPLACE, 1, lambda r, sp, k, ni, nj: W.run_tiles(r, sp, k, ni, nj, (1, 25, 20))),
        "strips_g1_k8": ("g1", NINE_INPLACE, 8, lambda r, sp, k, ni, nj: W.run_strips(r, sp, k, 3, ni)),
        "strips_two_phase_g1_k8": ("g1", NINE_INPLACE, 8, lambda r, sp, k, ni, nj: W.run_strips_two_phase(r, sp, k, 3, ni)),
        "rows_g1_k8": ("g1", NINE_INPLACE, 8, lambda r, sp, k, ni, nj: W.run_rows(r, sp, k, 4, ni)),
        "bands_g1_k8": ("g1", NINE_INPLACE, 8, lambda r, sp, k, ni, nj: W.run_bands(r, sp, k, 2, 5, ni)),
        "bands_multipass_g4_k16": ("g4", NINE_INPLACE, 16, lambda r, sp, k, ni, nj: W.run_bands(r, sp, k, 2, 10, ni)),
        "bands_fused_g5_k24": ("g5", NINE_INPLACE, 24, lambda r, sp, k, ni, nj: S.sweep_bands_fused(r, sp, k, 6)),
        "plane_g1_k4": ("g1", NINE_INPLACE, 4, lambda r, sp, k, ni, nj: W.run_tiles(r, sp, k, ni, nj, (1, 10, 18), (0, 1, 0), (3, 1, 1))),
        "block_g1_k4": ("g1", NINE_INPLACE, 4, lambda r, sp, k, ni, nj: W.run_tiles(r, sp, k, ni, nj, (2, 11, 20))),
        "auto_g5_k24": ("g5", NINE_INPLACE, 24, lambda r, sp, k, ni, nj: execute(r, sp, k, 4)),
        "inner2d_g1": ("g1", NINE_INPLACE, 8, lambda r, sp, k, ni, nj: S.sweep_inner(r, sp, k, 10, 12)),
        "inner3d_g1": ("g1", NINE_INPLACE, 8, lambda r, sp, k, ni, nj: S.sweep_inner(r, sp, k, 10, 12, 4)),
    }
    for name, (g, spec, k, run) in plans.items():
        ni, nj = SIZE[g]
        q[name] = lambda s, d, g=g, spec=spec, k=k, run=run, ni=ni, nj=nj: S.rows_to_cells(run(G.grid_rows(s, d, g), spec, k, ni, nj))
        o[name] = inplace_sql(dense[g], spec, k, ni, nj)
    for name, g, k, (ni, nj), run in (("batch_g8_k8", "g8", 8, (83, 11), lambda r, k: S.sweep_batch(r, NINE_INPLACE, k)), ("batch_g9_k4", "g9", 4, (720, 32), lambda r, k: S.sweep_batch(r, NINE_INPLACE, k)), ("bands_fused_g8", "g8", 8, (83, 11), lambda r, k: S.sweep_bands_fused(r, NINE_INPLACE, k, 4))):
        q[name] = lambda s, d, g=g, k=k, run=run: S.rows_to_cells(run(G.grid_rows(s, d, g), k))
        o[name] = (inplace_sql if g == "g8" else whole_steps_sql)(G.GRIDS[g].dense_sql(), NINE_INPLACE, k, ni, nj)
    q["snapshot_join_g1_k2"] = lambda s, d: S.snapshot_join(G.grid_cells(s, d, "g1"), NINE_SNAPSHOT, 2, 30, 24)
    o["snapshot_join_g1_k2"] = snapshot_sql(dense["g1"], NINE_SNAPSHOT, 2, 30, 24)
    q["snapshot_window_g4_k2"] = lambda s, d: S.rows_to_cells(S.snapshot_window(G.grid_rows(s, d, "g4"), NINE_SNAPSHOT, 2, 11))
    o["snapshot_window_g4_k2"] = snapshot_sql(dense["g4"], NINE_SNAPSHOT, 2, 50, 11)

    def residual_query(spec: StencilSpec):
        def run(s: SparkSession, d: str) -> DataFrame:
            rows = G.grid_rows(s, d, "g1")
            return S.residual(S.rows_to_cells(rows), S.rows_to_cells(S.sweep_reference(rows, spec, 1))).select("grid_id", "max_change")

        return run

    q["residual_g1"] = residual_query(NINE_INPLACE)
    o["residual_g1"] = f"SELECT a.grid_id, max(abs(b.v - a.v)) AS max_change FROM ({dense['g1']}) a JOIN ({inplace_sql(dense['g1'], NINE_INPLACE, 1, 30, 24)}) b ON a.i = b.i AND a.j = b.j GROUP BY 1"
    q["residual_snapshot_g1"] = residual_query(NINE_SNAPSHOT)
    o["residual_snapshot_g1"] = f"SELECT a.grid_id, max(abs(b.v - a.v)) AS max_change FROM ({dense['g1']}) a JOIN ({snapshot_sql(dense['g1'], NINE_SNAPSHOT, 1, 30, 24)}) b ON a.i = b.i AND a.j = b.j GROUP BY 1"
    for name, spec in (("steps_to_tolerance_g1", NINE_INPLACE), ("steps_to_tolerance_snapshot_g1", NINE_SNAPSHOT)):
        q[name] = lambda s, d, spec=spec: S.steps_to_tolerance(G.grid_rows(s, d, "g1"), spec, 4.0, 60).select("grid_id", "steps")
        o[name] = tolerance_sql(dense["g1"], spec, 4.0, 60, 30, 24)

    def until_by_bands(s: SparkSession, d: str) -> DataFrame:
        """The same by a wave plan, a step at a time."""
        _, steps, _ = S.iterate_until(G.grid_rows(s, d, "g4"), lambda r: W.run_bands(r, NINE_INPLACE, 1, 1, 10, 50), 8.0, 12)
        return s.createDataFrame([("all", steps)], "grid_id string, steps long")

    q["steps_to_tolerance_bands_g4"] = until_by_bands
    o["steps_to_tolerance_bands_g4"] = tolerance_sql(dense["g4"], NINE_INPLACE, 8.0, 12, 50, 11)
    q["wavefront_cells_g13c"] = lambda s, d: S.sweep_cell_wavefront(G.grid_cells(s, d, "g13c"), NINE_INPLACE, 2, 4, 4)
    o["wavefront_cells_g13c"] = inplace_sql(G.GRIDS["g13c"].dense_sql(), NINE_INPLACE, 2, 4, 4)
    q["grid_blocks_roundtrip"] = lambda s, d: S.rows_to_cells(G.blocks_to_rows(G.rows_to_blocks(G.grid_rows(s, d, "g4"), 16, 4)))
    o["grid_blocks_roundtrip"] = dense["g4"]
    q["grid_blocks"] = lambda s, d: G.rows_to_blocks(G.grid_rows(s, d, "g4"), 16, 4).select("grid_id", F.col("bi").cast("long").alias("bi"), F.col("bj").cast("long").alias("bj"), "i0", "j0", F.col("ni").cast("long").alias("ni"), F.col("nj").cast("long").alias("nj"), F.octet_length("data").cast("long").alias("bytes"))
    o["grid_blocks"] = f"SELECT grid_id, i // 16 AS bi, j // 4 AS bj, min(i) AS i0, min(j) AS j0, max(i) - min(i) + 1 AS ni, max(j) - min(j) + 1 AS nj, 8 * count(*) AS bytes FROM ({dense['g4']}) c GROUP BY 1, 2, 3"

    def sink(fmt: str):
        def run(s: SparkSession, d: str) -> DataFrame:
            path = f"{shared_dir(s)}/grid-{uuid.uuid4().hex}"
            cells = G.validated(G.grid_cells(s, d, "g4"))
            if fmt == "table":
                name = f"grid_{uuid.uuid4().hex}"
                G.write_grid_table(cells, name, path)
                return s.table(name)
            G.write_grid(cells, path, fmt)
            return G.read_grid(s, path, fmt)

        return run

    for fmt in ("parquet", "orc", "json", "csv", "text", "table"):
        q[f"sink_{fmt}_g4"], o[f"sink_{fmt}_g4"] = sink(fmt), dense["g4"]

    def agree(s: SparkSession, d: str) -> DataFrame:
        """Cells that any plan gives and the plain sweep doesn't, or the other way round: none."""
        rows = G.grid_rows(s, d, "g4")
        want = durable(S.rows_to_cells(S.sweep_reference(rows, NINE_INPLACE, 2)), "agree").select("grid_id", "i", "j", "v")
        n = ("strips", W.run_strips(rows, NINE_INPLACE, 2, 2, 50)), ("two phases", W.run_strips_two_phase(rows, NINE_INPLACE, 2, 2, 50)), ("rows", W.run_rows(rows, NINE_INPLACE, 2, 3, 50)), ("bands", W.run_bands(rows, NINE_INPLACE, 2, 1, 20, 50)), (
            "plane", W.run_tiles(rows, NINE_INPLACE, 2, 50, 11, (1, 25, 40), (0, 1, 0), (3, 1, 1))), ("block", W.run_tiles(rows, NINE_INPLACE, 2, 50, 11, (2, 30, 40))), ("fused", S.sweep_bands_fused(rows, NINE_INPLACE, 2, 2)), ("native", S.inplace_native(rows, NINE_INPLACE, 2, 50, 11)), ("inner tiles", S.sweep_inner(rows, NINE_INPLACE, 2, 10, 12, 2))
        out = None
        for name, plan in n:
            cells = durable(S.rows_to_cells(plan), "agree").select("grid_id", "i", "j", "v")
            one = cells.exceptAll(want).unionByName(want.exceptAll(cells)).select(F.lit(name).alias("plan"), "grid_id", "i", "j", "v")
            out = one if out is None else out.unionByName(one)
        return out

    q["executors_agree_g4"] = agree
    o["executors_agree_g4"] = "SELECT '' AS plan, 'all' AS grid_id, 0::bigint AS i, 0::bigint AS j, 0.0::double AS v WHERE false"
    return q, o
