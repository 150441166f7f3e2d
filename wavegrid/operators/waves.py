"""Wave plans: one grid swept by many tasks, in waves of tiles that do not depend on each other.

Each wave is one grouped map over messages (grid_id, key, kind, level, i0, n, data): a tile's own block, rows from its
neighbours, results. Messages are addressed by `key`, so that a wave is one shuffle of what moves. Every `cut` waves the
messages are written to the shared folder, which ends the lineage there; results are taken out there and do not come back. Input that later waves
take lies in a folder for each wave, so that each part is read once.

All plans give the bits of the plain sweep: `tests` compare them.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from wavegrid.functions.stencil import BandState, StencilSpec, combine, step_rows
from wavegrid.operators.sweeps import ROWS
from wavegrid.shared import durable

MESSAGE = "grid_id string, key long, kind string, level int, i0 long, n int, data binary"
OUT_PARTS = 64


class Box:
    """Messages of one group in, messages out."""

    def __init__(self, frame: pd.DataFrame | None):
        self.rows: list[tuple] = []
        if frame is not None:
            self.grid_id, self.key = frame["grid_id"].iloc[0], int(frame["key"].iloc[0])
            self.got = list(frame[["kind", "level", "i0", "n", "data"]].itertuples(index=False, name=None))

    def all(self, kind: str) -> list[tuple[int, int, np.ndarray]]:
        return sorted(((level, i0, np.frombuffer(data).reshape(n, -1)) for k, level, i0, n, data in self.got if k == kind), key=lambda x: x[:2])

    def one(self, kind: str, level: int) -> np.ndarray | None:
        return next((a for lv, _, a in self.all(kind) if lv == level), None)

    def send(self, key: int, kind: str, level: int, i0: int, rows: np.ndarray) -> None:
        rows = np.ascontiguousarray(rows, float)
        rows = rows.reshape(-1, rows.shape[-1])
        self.rows.append((self.grid_id, key, kind, level, i0, len(rows), rows.tobytes()))

    def hold(self, *kinds: str, since: int = 0) -> None:
        """Passes on what is not needed yet."""
        self.rows += [(self.grid_id, self.key, k, level, i0, n, data) for k, level, i0, n, data in self.got if k in kinds and level >= since]

    def frame(self) -> pd.DataFrame:
        return pd.DataFrame(self.rows, columns=["grid_id", "key", "kind", "level", "i0", "n", "data"])


def _blocks(rows: DataFrame, key, start: Callable[[Box, int, np.ndarray], None]) -> DataFrame:
    """Rows gathered to blocks by key; start(box, i0, block) sends each block's first messages."""

    def gather(frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values("i")
        box = Box(None)
        box.grid_id, box.key = frame["grid_id"].iloc[0], int(frame["key"].iloc[0])
        start(box, int(frame["i"].iloc[0]), np.array(frame["vals"].tolist(), float))
        return box.frame()

    return rows.withColumn("key", key.cast("long")).groupBy("grid_id", "key").applyInPandas(gather, MESSAGE)


def _wave(messages: DataFrame, turn: Callable[[Box], None]) -> DataFrame:
    def run(frame: pd.DataFrame) -> pd.DataFrame:
        box = Box(frame)
        if box.key < 0:  # results wait
            box.hold("out")
        else:
            turn(box)
        return box.frame()

    return messages.groupBy("grid_id", "key").applyInPandas(run, MESSAGE)


def _drive(messages: DataFrame | None, waves: int, turn_at: Callable[[int], Callable[[Box], None]], cut: int, label: str, source: DataFrame | None = None) -> DataFrame:
    """All waves; the messages that hold results. source: input by the wave (column `level`) that takes it."""
    done = []
    for w in range(waves):
        if source is not None:
            arrive = source.where(F.col("level") == w)
            messages = arrive if messages is None else messages.unionByName(arrive)
        messages = _wave(messages, turn_at(w))
        if (w + 1) % cut == 0 and w + 1 < waves:
            kept = durable(messages, label, by="kind").select(messages.columns)
            done.append(kept.where("kind = 'out'"))
            messages = kept.where("kind <> 'out'")
    for part in done:
        messages = messages.unionByName(part)
    return messages


def _result(messages: DataFrame) -> DataFrame:
    def unpack(frames):
        for frame in frames:
            rows = [(g, i0 + r, v) for g, i0, n, data in frame[["grid_id", "i0", "n", "data"]].itertuples(index=False) for r, v in enumerate(np.frombuffer(data).reshape(n, -1))]
            yield pd.DataFrame(rows, columns=["grid_id", "i", "vals"])

    return messages.where("kind = 'out'").mapInPandas(unpack, ROWS)


def _out(box: Box, i0: int, rows: np.ndarray) -> None:
    box.send(-1 - i0 % OUT_PARTS, "out", 0, i0, rows)


def advance(spec: StencilSpec, block: np.ndarray, i0: int, ni: int, up, down, a: int | None = None, b: int | None = None) -> np.ndarray:
    """One step of rows a to b of a block (all by default) that begins at row i0 of ni; up is new, down is old."""
    new = block.copy()
    lo = max(a or 0, int(i0 == 0))
    hi = min(len(block) if b is None else b, len(block) - int(i0 + len(block) == ni))
    if hi > lo:
        new[lo:hi] = step_rows(spec, block[lo - 1] if lo == 1 and i0 == 0 else new[lo - 1] if lo else up, block[lo:hi], block[hi] if hi < len(block) else down)
    return new


def _strip_of(ni: int, strips: int):
    return F.floor(F.col("i") * strips / ni)


def run_strips(rows: DataFrame, spec: StencilSpec, steps: int, workers: int, ni: int, cut: int = 8) -> DataFrame:
    """Column strips with interleaved neighbours: two half strips a worker, strip v takes step k in wave v + 2k."""
    strips = min(2 * workers, ni)
    if steps == 0:
        return rows

    def start(box: Box, i0: int, block: np.ndarray) -> None:
        box.send(box.key, "own", 0, i0, block)
        if box.key:
            box.send(box.key - 1, "down", 0, i0, block[0])

    def turn_at(w: int):
        def turn(box: Box) -> None:
            v, k = box.key, (w - box.key) // 2
            if w < v or (w - v) % 2 or k >= steps:
                box.hold("own", "up", "down")
                return
            (_, i0, block), = box.all("own")
            new = advance(spec, block, i0, ni, box.one("up", k + 1), box.one("down", k))
            if k + 1 == steps:
                _out(box, i0, new)
            else:
                box.send(v, "own", k + 1, i0, new)
                box.hold("down", since=k + 1)
            if v + 1 < strips:
                box.send(v + 1, "up", k + 1, i0 + len(block), new[-1])
            if v and k + 1 < steps:
                box.send(v - 1, "down", k + 1, i0, new[0])

        return turn

    return _result(_drive(_blocks(rows, _strip_of(ni, strips), start), strips + 2 * steps - 2, turn_at, cut, "strips"))


def run_strips_two_phase(rows: DataFrame, spec: StencilSpec, steps: int, workers: int, ni: int, cut: int = 8) -> DataFrame:
    """Column strips, one a worker: all rows but the last in one phase, the last in the next, when the neighbour's first row is there."""
    strips = max(1, min(workers, ni // 2))
    if steps == 0:
        return rows

    def start(box: Box, i0: int, block: np.ndarray) -> None:
        box.send(box.key, "own", 0, i0, block)
        if box.key:
            box.send(box.key - 1, "down", 0, i0, block[0])

    def turn_at(m: int, phase: int):
        def turn(box: Box) -> None:
            p, k = box.key, m - box.key
            if not 0 <= k < steps:
                box.hold("own", "half", "up", "down")
                return
            (_, i0, block), = box.all("own")
            if phase == 0:
                new = advance(spec, block, i0, ni, box.one("up", k + 1), None, b=len(block) - 1)
                box.send(p, "half", k, i0, new)
                box.hold("own", "down")
                if p:
                    box.send(p - 1, "down", k + 1, i0, new[0])
                return
            half = box.one("half", k).copy()
            if i0 + len(block) < ni:
                half[-1] = step_rows(spec, half[-2] if len(half) > 1 else box.one("up", k + 1), block[-1:], box.one("down", k))[0]
            if k + 1 == steps:
                _out(box, i0, half)
            else:
                box.send(p, "own", k + 1, i0, half)
                box.hold("down", since=k + 1)
            if p + 1 < strips:
                box.send(p + 1, "up", k + 1, i0 + len(block), half[-1])

        return turn

    return _result(_drive(_blocks(rows, _strip_of(ni, strips), start), 2 * (steps + strips - 1), lambda w: turn_at(w // 2, w % 2), cut, "two-phase"))


def run_rows(rows: DataFrame, spec: StencilSpec, steps: int, strips: int, ni: int, cut: int = 8) -> DataFrame:
    """The same tiles dealt out by step: worker k takes every strip from level k to k + 1; strips travel from worker to worker."""
    strips = min(strips, ni)
    if steps == 0:
        return rows

    def start(box: Box, i0: int, block: np.ndarray) -> None:
        v = box.key
        box.send(0, "strip", v, i0, block)

    def turn_at(w: int):
        def turn(box: Box) -> None:
            k, v = box.key, w - 2 * box.key
            waiting = {level: (i0, block) for level, i0, block in box.all("strip")}
            if v not in waiting:
                box.hold("strip", "up")
                return
            i0, block = waiting[v]
            new = advance(spec, block, i0, ni, box.one("up", v), waiting[v + 1][1][0] if v + 1 < strips else None)
            box.hold("strip", since=v + 1)
            if v + 1 < strips:
                box.send(k, "up", v + 1, i0, new[-1])
            if k + 1 < steps:
                box.send(k + 1, "strip", v, i0, new)
            else:
                _out(box, i0, new)

        return turn

    return _result(_drive(_blocks(rows, _strip_of(ni, strips), start), strips + 2 * steps - 2, turn_at, cut, "step-rows"))


def run_bands(rows: DataFrame, spec: StencilSpec, steps: int, sk: int, si: int, ni: int, cut: int = 8) -> DataFrame:
    """Skewed bands: band b takes slab s through sk steps in wave b + s. Only the slab's face and one row a level stay or move.

    Slabs join the waves when their turn comes, so that a wave's shuffle is what is active, not the grid. More bands than tasks at a time
    are simply later passes of the same waves.
    """
    if steps == 0:
        return rows
    bands, slabs = -(-steps // sk), -(-ni // si)

    def start(box: Box, i0: int, block: np.ndarray) -> None:
        box.send(0, "flow", box.key, i0, block)

    def turn_at(w: int):
        def turn(box: Box) -> None:
            b, s = box.key, w - box.key
            flow = [(i0, a) for level, i0, a in box.all("flow") if level == s]
            if not 0 <= s < slabs or not flow:
                box.hold("flow", "state")
                return
            i0, slab = flow[0]
            depth = min(sk, steps - b * sk)
            last: list[np.ndarray | None] = [None] * (depth + 1)
            seen = 0
            for level, at, row in box.all("state"):
                last[level], seen = row[0], at
            width = slab.shape[1]
            slab = slab[~np.isnan(slab).all(axis=1)] if b and len(slab) == 1 and np.isnan(slab).all() else slab
            band = BandState(spec, depth, last, seen)
            out = band.push(slab, final=s == slabs - 1)
            first = max(i0 - depth, 0)
            for level, row in enumerate(band.last):
                if row is not None and s < slabs - 1:
                    box.send(b, "state", level, band.seen, row)
            if b + 1 < bands:  # an empty face still has to arrive: it is one row of nothing
                box.send(b + 1, "flow", s, first, out if len(out) else np.full((1, width), np.nan))
            elif len(out):
                _out(box, first, out)

        return turn

    blocks = _blocks(rows, F.floor(F.col("i") / si), start)
    source = durable(blocks, "slabs", by="level").select(blocks.columns)
    return _result(_drive(None, bands + slabs - 1, turn_at, cut, "bands", source))


def run_tiles(rows: DataFrame, spec: StencilSpec, steps: int, ni: int, nj: int, tile: tuple[int, int, int], skew: tuple[int, int, int] = (1, 1, 2), wave: tuple[int, int, int] = (1, 1, 1), cut: int = 8) -> DataFrame:
    """Tiles of k, i' and j' with i' = i + a k, j' = j + b i + c k (skew = a, b, c); tile (K, I, J) runs in wave wk K + wi I + wj J.

    Plane tiles: tile = (1, si, sj), skew = (0, 1, 0), wave = (3, 1, 1). Block tiles: the defaults. A tile gets each value
    it reads from another tile as a message and sends each value that others read, once a reader.
    """
    if steps == 0:
        return rows
    sk, si, sj = tile
    a, b, c = skew
    nti = -(-(ni + a * steps) // si) + 1
    ntj = -(-(nj + b * ni + c * steps) // sj) + 1
    reach = sorted({*spec.dependences(), (1, 0, 0)})

    def tile_of(k, i, j):
        return ((k - 1) // sk, (i + a * k) // si, (j + b * i + c * k) // sj)

    def key_of(t) -> np.ndarray:
        return (t[0] * nti + t[1]) * ntj + t[2]

    def publish(box: Box, k, i, j, v, own: int) -> None:
        """To each other tile that reads a value, that value."""
        keys, picks = [], []
        for dk, di, dj in reach:
            x, y, z = k + dk, i + di, j + dj
            ok = (x >= 1) & (x <= steps) & (y >= 0) & (y < ni) & (z >= 0) & (z < nj)
            to = key_of(tile_of(x, y, z))
            ok &= to != own
            keys.append(to[ok])
            picks.append(np.flatnonzero(ok))
        both = np.unique(np.stack([np.concatenate(keys), np.concatenate(picks)]), axis=1)
        for to in np.unique(both[0]):
            p = both[1][both[0] == to]
            box.send(int(to), "cells", 0, 0, np.stack([k[p], i[p], j[p], v[p]], axis=1))

    def start(box: Box, i0: int, block: np.ndarray) -> None:
        i, j = (x.ravel() for x in np.mgrid[i0 : i0 + len(block), 0:nj])
        publish(box, np.zeros_like(i), i, j, block.ravel(), -1)

    def turn_at(w: int):
        def turn(box: Box) -> None:
            tk, ti, tj = box.key // (nti * ntj), box.key // ntj % nti, box.key % ntj
            if wave[0] * tk + wave[1] * ti + wave[2] * tj != w:
                box.hold("cells")
                return
            ks = np.arange(tk * sk + 1, min((tk + 1) * sk, steps) + 1)
            lo, hi = max(ti * si - a * ks[-1], 0), min((ti + 1) * si - a * ks[0], ni)
            if hi <= lo:
                return
            left = max(tj * sj - b * (hi - 1) - c * ks[-1], 0)  # columns that the tile can have
            right = min((tj + 1) * sj - b * lo - c * ks[0], nj)
            if right <= left:
                return
            k, i, j = (x.ravel() for x in np.meshgrid(ks, np.arange(lo, hi), np.arange(left, right), indexing="ij"))
            mine = (i + a * k) // si == ti
            mine &= (j + b * i + c * k) // sj == tj
            k, i, j = k[mine], i[mine], j[mine]
            if not len(k):
                return
            d = np.full((len(ks) + 1, hi - lo + 2, right - left + 2), np.nan)
            got = np.concatenate([m for _, _, m in box.all("cells")])
            d[got[:, 0].astype(int) - ks[0] + 1, got[:, 1].astype(int) - lo + 1, got[:, 2].astype(int) - left + 1] = got[:, 3]
            flat, (plane, line) = d.reshape(-1), (d[0].size, right - left + 2)
            at = (k - ks[0] + 1) * plane + (i - lo + 1) * line + j - left + 1
            rim = (i == 0) | (i == ni - 1) | (j == 0) | (j == nj - 1)
            front = 4 * k + 2 * i + j
            order = np.argsort(front, kind="stable")
            fresh = {(di, dj): f for di, dj, _, f in spec.points}
            for part in np.split(order, np.flatnonzero(np.diff(front[order])) + 1):
                inner, edge = at[part[~rim[part]]], at[part[rim[part]]]
                flat[edge] = flat[edge - plane]
                flat[inner] = combine(spec, lambda di, dj, inner=inner: flat[inner + di * line + dj - (0 if fresh.get((di, dj)) else plane)])
            v = flat[at]
            publish(box, k, i, j, v, box.key)
            end = k == steps
            for row in np.unique(i[end]):
                p = end & (i == row)
                box.send(-1 - int(row) % OUT_PARTS, "out", int(j[p].min()), int(row), v[p][None])

        return turn

    key = F.col("key")
    when = wave[0] * F.floor(key / (nti * ntj)) + wave[1] * (F.floor(key / ntj) % nti) + wave[2] * (key % ntj)
    blocks = _blocks(rows, F.floor(F.col("i") / max(si, 1)), start).withColumn("level", when.cast("int"))
    source = durable(blocks, "tile-input", by="level").select(blocks.columns)
    last = wave[0] * ((steps - 1) // sk) + wave[1] * (nti - 1) + wave[2] * (ntj - 1)
    messages = _drive(None, last + 1, turn_at, cut, "tiles", source)

    def join(frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values("level")
        return pd.DataFrame({"grid_id": [frame["grid_id"].iloc[0]], "i": [frame["i0"].iloc[0]], "vals": [np.concatenate([np.frombuffer(x) for x in frame["data"]])]})

    return messages.where("kind = 'out'").groupBy("grid_id", "i0").applyInPandas(join, ROWS)
