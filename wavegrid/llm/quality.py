"""A quality classifier: a generalised additive model with pairwise interactions.

Texts become a few shape measures (lengths, repetition, symbols, case, lines), each cut into bins at quantiles. Boosting
goes round the features in turn: each step fits a tree of up to three leaves to the current residuals over one
feature's bins and adds a small part of it to that feature's lookup table. Then the pairs of features whose grid of
residuals promises most get tables of their own, boosted alike with trees that cut one axis and, on
either side, the other. A score is the logistic of an intercept plus one entry from each table: bin numbers by binary
search, then vectorised additions.

The fit uses at most `max_rows` labelled rows (the first by a hash of the id; a documented bound); scoring covers every
row and whole texts. Only the text is an input.

Defined cases: null and empty texts have all measures 0 and get the score of that point. Labels that are null are not
learnt from. With no labels every score is 0.5; with one class it is near that class's rate. Ids that repeat are
scored row by row. An empty table gives an empty result. Other columns pass through `score_quality`; columns that bear the name of
an output column are replaced.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field
from itertools import combinations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

FEATURES = (
    "log_words", "mean_word", "sd_word", "distinct", "top_word", "longest_run", "adjacent_equal", "upper", "digit", "symbol", "mark",
    "wide", "pipe", "sentence_end", "short", "log_lines", "equal_lines", "caps_words", "symbol_words", "mean_line")
_BYTES = np.arange(256)
_UPPER = (_BYTES >= 65) & (_BYTES <= 90)
_LOWER = (_BYTES >= 97) & (_BYTES <= 122)
_DIGIT = (_BYTES >= 48) & (_BYTES <= 57)
_SPACE = (_BYTES == 32) | ((_BYTES >= 9) & (_BYTES <= 13))
_MARK = np.isin(_BYTES, list(b".,;:?'\"-"))
_WIDE = _BYTES >= 128
_SYMBOL = (_BYTES > 32) & (_BYTES < 127) & ~(_UPPER | _LOWER | _DIGIT | _MARK)
_CLASSES = np.stack([_UPPER, _LOWER, _DIGIT, _SPACE, _MARK, _WIDE, _SYMBOL, _BYTES == 124]).astype(float)


def measures(text: str | None) -> np.ndarray:
    raw = text.encode() if text else b""
    words = raw.split()
    out = np.zeros(len(FEATURES))
    if not words:
        return out
    upper, lower, digit, _, mark, wide, symbol, pipe = _CLASSES @ np.bincount(np.frombuffer(raw, np.uint8), minlength=256)
    n, size = len(words), len(raw)
    lens = np.fromiter(map(len, words), np.int64, n)
    counts = Counter(words)
    number = {w: i for i, w in enumerate(counts)}
    ids = np.fromiter(map(number.__getitem__, words), np.int64, n)
    change = np.flatnonzero(np.concatenate([[True], ids[1:] != ids[:-1], [True]]))
    lines = raw.split(b"\n")
    last = np.frombuffer(raw, np.uint8)
    word_end = np.flatnonzero(~_SPACE[last] & np.append(_SPACE[last[1:]], True))
    ends = last[word_end]
    sd = float(lens.std())
    out[:] = (
        np.log1p(n), lens.mean(), sd, len(counts) / n, max(counts.values()) / n, np.log1p(np.diff(change).max()), 1 - (len(change) - 1) / n,
        upper / max(upper + lower, 1), digit / size, symbol / size, mark / size, wide / size, np.log1p(pipe) / np.log1p(n), np.isin(ends, (33, 46, 63)).mean(),
        (lens <= 3).mean(), np.log1p(len(lines)), 1 - len(set(lines)) / len(lines), sum(map(bytes.isupper, counts)) / len(counts), _SYMBOL[ends].mean(), np.log1p(size / len(lines)))
    return out


@dataclass
class Model:
    cuts: list[np.ndarray] = field(default_factory=list)  # of each feature
    coarse: list[np.ndarray] = field(default_factory=list)  # for the pairs
    single: list[np.ndarray] = field(default_factory=list)
    pairs: list[tuple[int, int, np.ndarray]] = field(default_factory=list)
    base: float = 0.0

    def score(self, x: np.ndarray) -> np.ndarray:
        total = np.full(len(x), self.base)
        for f, table in enumerate(self.single):
            total += table[np.searchsorted(self.cuts[f], x[:, f], "right")]
        if self.pairs:
            bins = {f: np.searchsorted(self.coarse[f], x[:, f], "right") for p in self.pairs for f in p[:2]}
            for f, g, table in self.pairs:
                total += table[bins[f], bins[g]]
        return 1 / (1 + np.exp(-total))


def _cut(total: np.ndarray, weight: np.ndarray, least: float) -> tuple[float, int]:
    """Best place to cut a row of bins in two (after that many bins), and its gain."""
    g, h = np.cumsum(total)[:-1], np.cumsum(weight)[:-1]
    rest_g, rest_h = total.sum() - g, weight.sum() - h
    gain = np.where((h >= least) & (rest_h >= least), g * g / (h + 1) + rest_g * rest_g / (rest_h + 1), -1.0)
    if not len(gain) or gain.max() < 0:
        return 0.0, 0
    at = int(gain.argmax())
    return float(gain[at] - total.sum() ** 2 / (weight.sum() + 1)), at + 1


def _leaf(total: np.ndarray, weight: np.ndarray) -> float:
    return float(total.sum() / (weight.sum() + 1))


def _line_tree(total: np.ndarray, weight: np.ndarray, least: float) -> np.ndarray:
    """Values over the bins of a tree with up to three leaves."""
    out = np.full(len(total), _leaf(total, weight))
    gain, at = _cut(total, weight, least)
    if not at:
        return out
    sides = [slice(0, at), slice(at, len(total))]
    more = [_cut(total[s], weight[s], least) for s in sides]
    for s in sides:
        out[s] = _leaf(total[s], weight[s])
    k = int(more[1][0] > more[0][0])
    if more[k][1]:
        a = sides[k].start
        for s in (slice(a, a + more[k][1]), slice(a + more[k][1], sides[k].stop)):
            out[s] = _leaf(total[s], weight[s])
    return out


def _grid_tree(total: np.ndarray, weight: np.ndarray, least: float) -> np.ndarray:
    """Values over a grid: one axis is cut once, each side is cut once along the other."""
    best, out = -1.0, np.full(total.shape, _leaf(total, weight))
    for turned in (False, True):
        t, w = (total.T, weight.T) if turned else (total, weight)
        for at in range(1, len(t)):
            gain, parts = 0.0, []
            for s in (slice(0, at), slice(at, len(t))):
                g, c = _cut(t[s].sum(axis=0), w[s].sum(axis=0), least)
                gain += g + t[s].sum() ** 2 / (w[s].sum() + 1)
                parts.append((s, c))
            if gain > best:
                best, grid = gain, np.zeros(t.shape)
                for s, c in parts:
                    for u in (slice(0, c), slice(c, t.shape[1])):
                        grid[s, u] = _leaf(t[s, u], w[s, u])
                out = grid.T if turned else grid
    return out


def fit(x: np.ndarray, y: np.ndarray, bins: int = 32, grid: int = 8, rounds: int = 150, pair_rounds: int = 40, pairs: int = 8, rate: float = 0.1, least: float = 2.0) -> Model:
    model = Model()
    if not len(y):
        return model
    n, f = x.shape
    mean = np.clip(y.mean(), 1 / (n + 2), 1 - 1 / (n + 2))
    model.base = float(np.log(mean / (1 - mean)))
    if y.min() == y.max():
        return model
    quantiles = lambda v, k: np.unique(np.quantile(v, np.arange(1, k) / k))
    model.cuts, model.coarse = [quantiles(x[:, i], bins) for i in range(f)], [quantiles(x[:, i], grid) for i in range(f)]
    at = [np.searchsorted(model.cuts[i], x[:, i], "right") for i in range(f)]
    model.single = [np.zeros(len(c) + 1) for c in model.cuts]
    total = np.full(n, model.base)
    for _ in range(rounds):
        for i in range(f):
            p = 1 / (1 + np.exp(-total))
            size = len(model.single[i])
            step = rate * _line_tree(np.bincount(at[i], y - p, size), np.bincount(at[i], p * (1 - p), size), least)
            model.single[i] += step
            total += step[at[i]]
    rough = [np.searchsorted(model.coarse[i], x[:, i], "right") for i in range(f)]
    shape = [len(c) + 1 for c in model.coarse]

    def sums(i: int, j: int) -> tuple[np.ndarray, np.ndarray]:
        p = 1 / (1 + np.exp(-total))
        cell, size = rough[i] * shape[j] + rough[j], shape[i] * shape[j]
        return np.bincount(cell, y - p, size).reshape(shape[i], shape[j]), np.bincount(cell, p * (1 - p), size).reshape(shape[i], shape[j])

    promise = []
    for i, j in combinations(range(f), 2):
        g, h = sums(i, j)
        promise.append((float((g * g / (h + 1)).sum()), i, j))
    chosen = [(i, j) for _, i, j in sorted(promise, reverse=True)[:pairs]]
    tables = {ij: np.zeros((shape[ij[0]], shape[ij[1]])) for ij in chosen}
    for _ in range(pair_rounds):
        for i, j in chosen:
            step = rate * _grid_tree(*sums(i, j), least)
            tables[i, j] += step
            total += step[rough[i], rough[j]]
    model.pairs = [(i, j, t) for (i, j), t in tables.items()]
    return model


def fit_quality(docs: DataFrame, labels: DataFrame, max_rows: int = 20_000, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality") -> Model:
    """Fits on labelled rows whose crc32(id as text) mod 4 is not 2, at most max_rows of them."""
    seen = labels.where((F.crc32(F.col(id_col).cast("string").cast("binary")) % 4 != 2) & F.col(label_col).isNotNull())
    some = seen.groupBy(id_col).agg(F.max(label_col).alias("y_")).orderBy(F.xxhash64(id_col), id_col).limit(max_rows)
    texts = docs.select(id_col, F.col(text_col).alias("text_")).join(F.broadcast(some), id_col)

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            yield pd.DataFrame({"id": frame[id_col], "y": frame["y_"].astype(float), "x": [measures(t).tolist() for t in frame["text_"]]})

    got = texts.mapInPandas(run, "id long, y double, x array<double>").orderBy(F.xxhash64("id"), "id").limit(2 * max_rows).toPandas()
    x = np.array(got["x"].tolist(), float).reshape(-1, len(FEATURES))
    return fit(x, got["y"].to_numpy(float))


def score_quality(docs: DataFrame, model: Model, text_col: str = "text", cut: float = 0.7) -> DataFrame:
    """docs with score (0 to 1) and predicted (1 from `cut` on)."""
    docs = docs.drop(*[c for c in docs.columns if c.lower() in ("score", "predicted")])

    @F.pandas_udf("double")
    def score(texts: pd.Series) -> pd.Series:
        x = np.array([measures(t) for t in texts]).reshape(-1, len(FEATURES))
        return pd.Series(model.score(x))

    return docs.withColumn("score", score(F.col(text_col))).withColumn("predicted", (F.col("score") >= cut).cast("int"))
