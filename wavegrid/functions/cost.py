"""Run-time models as SQL expressions over columns ni, nj, nk, p (and sk, si, sj), for one machine profile (alpha, beta, tau).

They are text, so that the same formula serves DataFrames (F.expr), SQL users and tests; whole-stage code generation
makes each a line of arithmetic. alpha: seconds a cell; beta: start-up of a message; tau: seconds a value moved.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Profile:
    name: str
    alpha: float
    beta: float
    tau: float

    def __str__(self) -> str:
        return self.name


#: Published constants of the reference machine (fixed values).
PUBLISHED = Profile("published", 5.5e-8, 4.1e-6, 5.3e-9)


def _d(x: str) -> str:
    return f"cast({x} as double)"


def message(values: str, m: Profile) -> str:
    return f"({m.tau!r} * {values} + {m.beta!r})"


def strip_tile(m: Profile) -> str:
    return f"({m.alpha!r} * nj * ({_d('ni')} / p) + 4 * {message('nj', m)})"


def strips(m: Profile) -> str:
    return f"((nk + p - 1) * {strip_tile(m)})"


def strips_latency(m: Profile) -> str:
    return f"((p - 1) * {strip_tile(m)})"


def band_tile(m: Profile) -> str:
    return f"({m.alpha!r} * sk * si * nj + 2 * {message('nj * si', m)})"


def band_tiles() -> str:
    return f"(({_d('nk')} / (sk * p)) * ({_d('(ni + sk)')} / si))"


def band_wait() -> str:
    return f"((p - 1) * ({_d('sk')} / si + 1))"


def bands(m: Profile) -> str:
    return f"(({band_tiles()} + {band_wait()}) * {band_tile(m)})"


def bands_latency(m: Profile) -> str:
    return f"({band_wait()} * {band_tile(m)})"


def idle_free(always: bool = True) -> str:
    """No worker waits for its next pass; `always` applies it to single passes too."""
    rule = "(p - 1) * sk + p * si <= ni"
    return f"({rule})" if always else f"({rule} or nk <= sk * p)"


def step_rows(m: Profile) -> str:
    """Derived: one step a worker, several passes."""
    return f"((({_d('nk')} / p) * ({_d('ni')} / si) + 2 * (p - 1)) * ({m.alpha!r} * nj * si + 2 * {message('nj * (si + 1)', m)}))"


def plane(m: Profile) -> str:
    """Derived: i and j tiled, workers along i (si = ni / p), tiles of sj columns after the skew."""
    si = f"({_d('ni')} / p)"
    return f"((nk * (nj + {si}) / sj + (p - 1) * ({si} / sj + 1)) * ({m.alpha!r} * {si} * sj + 4 * {message('sj', m)}))"


def plane_idle_free() -> str:
    si = f"({_d('ni')} / p)"
    return f"({si} / sj + 2 <= (nj + {si}) / sj)"


def block_tiles() -> str:
    return f"(({_d('nk')} / (sk * pk)) * ({_d('(ni + sk)')} / (si * pi)) * ({_d('(nj + si + sk)')} / sj))"


def block_wait() -> str:
    """Tiles until the last worker starts: bands begin sk rows and 2 sk columns further on, rows of tiles si columns."""
    return f"((pk - 1) * (1 + {_d('sk')} / si + 2 * {_d('sk')} / sj) + (pi - 1) * (1 + {_d('si')} / sj))"


def block_tile(m: Profile) -> str:
    return f"({m.alpha!r} * sk * si * sj + 2 * {message('si * sj', m)} + 2 * {message('sk * sj', m)})"


def block(m: Profile) -> str:
    """Derived: i, j and k tiled, pk x pi workers along k and i."""
    return f"(({block_tiles()} + {block_wait()}) * {block_tile(m)})"


def rows_idle_free() -> str:
    return "(2 * p * si <= ni)"


def serial(m: Profile) -> str:
    return f"({m.alpha!r} * ni * nj * nk)"


def column(formula: str) -> Column:
    return F.expr(formula)


def register(spark, m: Profile = PUBLISHED) -> None:
    """strips_seconds(ni, nj, nk, p) and bands_seconds(ni, nj, nk, p, sk, si) for SQL users, as SQL functions (no Python)."""
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION strips_seconds(ni BIGINT, nj BIGINT, nk BIGINT, p BIGINT) RETURNS DOUBLE RETURN {strips(m)}")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION bands_seconds(ni BIGINT, nj BIGINT, nk BIGINT, p BIGINT, sk BIGINT, si BIGINT) RETURNS DOUBLE RETURN {bands(m)}")
