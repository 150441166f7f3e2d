"""Nine-point stencils: what a cell reads, with which weight, and whether from this step or the last."""

from __future__ import annotations

from dataclasses import dataclass, replace

import numpy as np

#: Offsets in the order in which terms are added; every executor and every oracle adds in this order.
ORDER = ((-1, -1), (-1, 0), (-1, 1), (0, -1), (0, 0), (0, 1), (1, -1), (1, 0), (1, 1))
FRESH = frozenset(ORDER[:4])  # already updated when a cell's turn comes, in row order


@dataclass(frozen=True)
class StencilSpec:
    name: str
    weights: tuple[float, ...]  # in ORDER; 0 for a point that is not read
    omega: float = 1.0
    in_place: bool = True

    @property
    def points(self) -> list[tuple[int, int, float, bool]]:
        return [(di, dj, w, self.in_place and (di, dj) in FRESH) for (di, dj), w in zip(ORDER, self.weights, strict=True) if w]

    def dependences(self) -> list[tuple[int, int, int]]:
        """Vectors (dk, di, dj) from a cell's source to the cell; also what keeps an old value from being overwritten too early."""
        out = set()
        for di, dj, _, fresh in self.points:
            out.add((0, -di, -dj) if fresh else (1, -di, -dj))
        return sorted(out)


NINE_INPLACE = StencilSpec("nine_inplace", tuple(x / 16 for x in (1, 2, 1, 2, 4, 2, 1, 2, 1)))
NINE_SNAPSHOT = replace(NINE_INPLACE, name="nine_snapshot", in_place=False)
FIVE_INPLACE = StencilSpec("five_inplace", (0, 0.125, 0, 0.125, 0.5, 0.125, 0, 0.125, 0))
FIVE_SNAPSHOT = replace(FIVE_INPLACE, name="five_snapshot", in_place=False)


def over_relaxed(spec: StencilSpec, omega: float) -> StencilSpec:
    return replace(spec, name=f"{spec.name}_{omega}", omega=omega)


def combine(spec: StencilSpec, get) -> np.ndarray:
    """The new value from get(di, dj), an array of the neighbours at that offset."""
    total = None
    for di, dj, w, _ in spec.points:
        term = w * get(di, dj)
        total = term if total is None else total + term
    return total if spec.omega == 1.0 else (1 - spec.omega) * get(0, 0) + spec.omega * total


def step_rows(spec: StencilSpec, up: np.ndarray, old: np.ndarray, down: np.ndarray) -> np.ndarray:
    """New values of neighbouring interior rows `old`; up is the row above (new if in place), down the old row below.

    First and last cell of each row are rim. In place, cells with equal 2 r + j do not read each other, and lie at a
    constant stride in memory: each such line is one vector operation.
    """
    rows, n = old.shape
    a = np.empty((rows + 2, n))
    a[0], a[1:-1], a[-1] = up, old, down
    if n < 3:
        return a[1:-1].copy()
    if not spec.in_place:
        out = a[1:-1].copy()
        out[:, 1:-1] = combine(spec, lambda di, dj: a[1 + di : 1 + di + rows, 1 + dj : n - 1 + dj])
        return out
    flat, stride = a.reshape(-1), n - 2
    for c in range(3, 2 * rows + n - 1):
        r0, r1 = max(1, -(-(c - n + 2) // 2)), min(rows, (c - 1) // 2)
        if r1 < r0:
            continue
        first, last = r0 * n + c - 2 * r0, r1 * n + c - 2 * r1

        def get(di: int, dj: int, first=first, last=last) -> np.ndarray:
            shift = di * n + dj
            return flat[first + shift : last + shift + 1 : max(stride, 1)]

        flat[first : last + 1 : max(stride, 1)] = combine(spec, get)
    return a[1:-1].copy()


def sweep_stack(spec: StencilSpec, grids: np.ndarray, steps: int, depth: int = 1) -> np.ndarray:
    """`steps` whole steps of equal grids (ni, nj, grids), a fixed rim; in place `depth` steps run through the grids together.

    Cells with equal 4 k + 2 i + j do not read each other, so all of them, of all steps of a pass, are one vector operation. The
    grid is stored by lines of equal 2 i + j, in which such cells lie side by side; the line of step k is 4 k behind and its
    rows 2 k before those of step 0, so that all steps have the same columns at a time.
    """
    ni, nj, count = grids.shape
    out = grids.astype(float)
    if ni < 3 or nj < 3 or not steps:
        return out
    if not spec.in_place:
        for _ in range(steps):
            old = out.copy()
            out[1:-1, 1:-1] = combine(spec, lambda di, dj, old=old: old[1 + di : ni - 1 + di, 1 + dj : nj - 1 + dj])
        return out
    depth = min(depth, steps)
    before, left = 4 * depth + 4, 2 * depth + 2  # room for the lines and rows of the last step of a pass
    width, lines = left + ni + 1, before + 2 * ni + nj + 4 * depth + 4
    store = np.zeros((lines, width + 2 * depth, count))
    cell, line = store.strides[1], store.strides[0]
    view = np.lib.stride_tricks.as_strided
    inside = view(store[before:, left:], (ni, nj, count), (2 * line + cell, line, store.strides[2]))
    inside[...] = out
    fronts = view(store[before - 4 :, left - 2 :], (2 * ni + nj + 4 * depth + 8, depth, ni + 2 * depth + 2, count), (line, -4 * line - 2 * cell, cell, store.strides[2]))
    size = (depth, (nj + 1) // 2 + 1, count)
    total, term, points = np.empty(size), np.empty(size), spec.points
    if count == 1:
        fronts, total, term = fronts[..., 0], total[..., 0], term[..., 0]
    for done in range(0, steps, depth):
        k = np.arange(min(depth, steps - done))
        live = np.zeros((len(k), ni + 2 * len(k)), bool)  # rows that step k may write, by row of step 0
        for x in k:
            live[x, 1 + 2 * x : ni - 1 + 2 * x] = True
        rows = np.flatnonzero(live.any(axis=0))
        for c in range(3, 2 * (ni - 2 + 2 * int(k[-1])) + nj - 1):
            m0, m1 = max(rows[0], -(-(c - nj + 2) // 2)), min(rows[-1], (c - 1) // 2)
            if m1 < m0:
                continue
            t, u = total[: len(k), : m1 - m0 + 1], term[: len(k), : m1 - m0 + 1]
            for n, (di, dj, w, _) in enumerate(points):
                np.multiply(fronts[c + 4 + 2 * di + dj, : len(k), m0 + 2 + di : m1 + 3 + di], w, u if n else t)
                if n:
                    np.add(t, u, t)
            own = fronts[c + 4, : len(k), m0 + 2 : m1 + 3]
            if spec.omega != 1.0:
                np.multiply(t, spec.omega, out=t)
                np.add((1 - spec.omega) * own, t, out=t)
            own_rows = live[:, m0 : m1 + 1]
            if own_rows.all():
                own[...] = t
            else:
                np.copyto(own, t, where=own_rows if count == 1 else own_rows[:, :, None])
    return inside.copy()


def sweep(spec: StencilSpec, grid: np.ndarray, steps: int, depth: int = 1) -> np.ndarray:
    """`steps` whole steps of one grid with a fixed rim, `depth` of them at a time."""
    return sweep_stack(spec, grid[:, :, None], steps, depth)[:, :, 0]


def sweep_plain(spec: StencilSpec, grid: np.ndarray, steps: int) -> np.ndarray:
    """The same by three plain loops: the definition that tests compare with."""
    now = grid.astype(float).copy()
    for _ in range(steps):
        read = now if spec.in_place else now.copy()
        for i in range(1, len(now) - 1):
            for j in range(1, now.shape[1] - 1):
                now[i, j] = combine(spec, lambda di, dj, i=i, j=j: read[i + di, j + dj])
    return now


def sweep_tiled(spec: StencilSpec, grid: np.ndarray, steps: int, ci: int, cj: int, ck: int = 1) -> np.ndarray:
    """In-place sweep in inner tiles of ci x cj cells and ck steps, skewed so that tiles may run one after another; inside, line by line."""
    now = np.ascontiguousarray(grid, float).copy()
    ni, nj = now.shape
    flat, stride = now.reshape(-1), nj - 2
    if ni < 3 or nj < 3:
        return now
    for k0 in range(0, steps, ck):
        k1 = min(k0 + ck, steps)
        for ti in range(0, ni + k1 - k0, ci):
            for tj in range(0, nj + ni + 2 * (k1 - k0), cj):
                for k in range(k1 - k0):
                    top, end = max(1, ti - k), min(ni - 1, ti + ci - k)  # rows
                    low, high = tj - 2 * k, tj + cj - 2 * k  # of i + j
                    for c in range(max(2 * top + 1, low + top), min(2 * (end - 1) + nj - 2, high - 1 + end - 1) + 1):
                        i0 = max(top, -(-(c - nj + 2) // 2), c - high + 1)
                        i1 = min(end - 1, (c - 1) // 2, c - low)
                        if i1 < i0:
                            continue
                        first, last = i0 * nj + c - 2 * i0, i1 * nj + c - 2 * i1
                        flat[first : last + 1 : max(stride, 1)] = combine(spec, lambda di, dj, first=first, last=last: flat[first + di * nj + dj : last + di * nj + dj + 1 : max(stride, 1)])
    return now


class BandState:
    """A band of `depth` steps as a stream operator: rows go in at one level, come out `depth` levels up.

    When a row arrives, row r - l can be taken to level l, for l = 1 ... depth: it is the sweep with i skewed by k. The
    state is the last row of each level: depth + 1 rows, however tall the grid.
    """

    def __init__(self, spec: StencilSpec, depth: int, last: list[np.ndarray | None] | None = None, seen: int = 0):
        if not spec.in_place:
            raise ValueError("bands are for in-place stencils")
        self.spec, self.depth, self.seen = spec, depth, seen
        self.last: list[np.ndarray | None] = last or [None] * (depth + 1)

    def push(self, rows: np.ndarray, final: bool = False) -> np.ndarray:
        """The rows that the arrival of these (or, if final, also the end) completes, in order."""
        flow, before_all = rows, self.seen
        self.seen += len(rows)
        for level in range(1, self.depth + 1):
            before = self.last[level - 1]
            known = flow if before is None else np.vstack([before[None], flow])
            first = max(before_all - level + 1, 0) - (before is not None)  # index of known[0]
            if len(flow):
                self.last[level - 1] = flow[-1]
            todo = len(known) if final else len(known) - 1
            if todo <= 0:
                flow = rows[:0]
                continue
            out = known[:todo].copy()
            a, b = int(first == 0), todo - 1 if final else todo  # the rims pass as they are
            if b > a:
                up = out[0] if a else self.last[level]
                out[a:b] = step_rows(self.spec, up, known[a:b], known[b])
            flow = out
        if len(flow):
            self.last[self.depth] = flow[-1]
        return flow
