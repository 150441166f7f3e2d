"""SentencePiece encoding and decoding with the n best segmentations.

A text becomes a lattice: its characters are the nodes, every piece of the vocabulary that matches is an edge. A forward
Viterbi pass gives each node the score of the best way to reach it. These scores are exact estimates for a search from the end
back to the start (A*), so the search takes the segmentations off its queue from best to worst and looks at little else.

No piece has a word mark after another character, so a text's lattice falls into independent units, one for each word
with the space before it. Units repeat: each is searched once per worker while a bounded dictionary holds it, and the n best of a text
are merged from its units' lists by how much each alternative costs.

Scores: the stored score of a piece ("stored"), or for vocabularies whose scores are only merge ranks the logarithm of
Zipf's share of the rank ("zipf", the default: sums of bare ranks prefer many short pieces of low rank to whole words). Characters without a piece become byte pieces, each at a cost above that of any piece.
Decoding joins pieces, turns byte pieces into UTF-8 and marks into spaces, and takes off the space in front: for texts
without the mark character itself it gives back the text exactly.

Defined cases: null and empty texts have one segmentation, with no pieces and score 0, and decode to an empty text. Ids that
repeat or are null are encoded row by row. An empty table gives an empty result. Other columns are not read.
"""

from __future__ import annotations

import gc
import heapq
import math
import re
import struct
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

MARK = "▁"
STOPS = ".,;:!?\n\"()"  # begin a unit, where no piece has one of them after another character


class _Known(dict):
    """Units met before: (least cost, its ids as little-endian 32-bit bytes, loss of the second best or infinity).

    Two generations bound the memory: units not met during a whole generation are forgotten.
    """

    def __init__(self, pieces: Pieces, most: int = 400_000):
        super().__init__()
        self.pieces, self.most, self.before = pieces, most, {}

    def __missing__(self, unit: str) -> tuple[float, bytes, float]:
        found = self.before.get(unit)
        if found is None:
            best, *more = self.pieces.unit_nbest(unit, 2)
            found = (best[0], _bytes(best[1]), more[0][0] - best[0] if more else math.inf)
        self[unit] = found
        return found

    def turn(self) -> None:
        """Begins a generation when this one is full."""
        if len(self) > self.most:
            self.before = dict(self)
            self.clear()


def _bytes(ids: tuple[int, ...]) -> bytes:
    return struct.pack(f"<{len(ids)}I", *ids)


class Pieces:
    """Vocabulary as an automaton that finds all pieces in a unit in one pass; a piece's value is (length, ids, cost)."""

    def __init__(self, path: str, scores: str = "zipf"):
        import ahocorasick
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        self.size = model.get_piece_size()
        self.text = [model.id_to_piece(i) for i in range(self.size)]
        self.byte_of = {i: int(self.text[i][3:5], 16) for i in range(self.size) if model.is_byte(i)}
        self.byte_id = {b: i for i, b in self.byte_of.items()}
        self.raw = [bytes((self.byte_of[i],)) if i in self.byte_of else t.replace(MARK, " ").encode() for i, t in enumerate(self.text)]
        plain = [i for i in range(self.size) if not (model.is_byte(i) or model.is_control(i) or model.is_unknown(i) or model.is_unused(i))]
        share = math.log(sum(1 / (k + 2) for k in range(len(plain))))
        rank = {i: k for k, i in enumerate(sorted(plain, key=lambda i: (-model.get_score(i), i)))}
        self.score = {i: model.get_score(i) if scores == "stored" else -math.log(rank[i] + 2) - share for i in plain}
        self.byte_cost = 25.0 if scores != "stored" else 1 - min(self.score.values(), default=0.0)
        self.find = ahocorasick.Automaton()
        for i in plain:
            if MARK in self.text[i].lstrip(MARK):
                raise ValueError("a piece has a word mark inside: units are not independent")
            self.find.add_word(self.text[i], (len(self.text[i]), (i,), -self.score[i]))
        self.find.make_automaton()
        self.single = frozenset(self.text[i] for i in plain if len(self.text[i]) == 1)
        stops = set(STOPS)
        for i in plain:
            stops -= {y for x, y in zip(self.text[i], self.text[i][1:], strict=False) if y in stops and x != MARK and x not in STOPS}
        stop = re.escape("".join(sorted(stops))) or "\\0"
        self.units = re.compile(f"{MARK}*(?:[^{MARK}{stop}]+|[{stop}]+[^{MARK}{stop}]*)|{MARK}+")
        self.known = _Known(self)

    def lattice(self, unit: str) -> tuple[list[float], list[list]]:
        """Least cost (negated score) to reach each node, and the edges into each: (least cost by it, from, ids, cost)."""
        n = len(unit)
        least, into = [0.0] + [math.inf] * n, [[] for _ in range(n + 1)]
        if not self.single.issuperset(unit):
            return self._with_bytes(unit, least, into)
        for end, (size, ids, cost) in self.find.iter(unit):
            total = least[end + 1 - size] + cost
            into[end + 1].append((total, end + 1 - size, ids, cost))
            if total < least[end + 1]:
                least[end + 1] = total
        return least, into

    def _with_bytes(self, unit: str, least: list[float], into: list[list]) -> tuple[list[float], list[list]]:
        """The same where some characters have no piece."""
        for end, (size, ids, cost) in self.find.iter(unit):
            into[end + 1].append((end + 1 - size, ids, cost))
        for i, c in enumerate(unit):
            if c not in self.single:
                raw = c.encode()
                into[i + 1].append((i, tuple(self.byte_id[b] for b in raw), self.byte_cost * len(raw)))
            into[i + 1] = [(least[start] + cost, start, ids, cost) for start, ids, cost in into[i + 1]]
            least[i + 1] = min(into[i + 1])[0]
        return least, into

    def unit_nbest(self, unit: str, n: int) -> list[tuple[float, tuple[int, ...]]]:
        """Up to n (cost, ids) of a unit, best first."""
        least, into = self.lattice(unit)
        queue, out, order = [(least[-1], 0, len(unit), 0.0, None)], [], 0
        while queue:
            _, _, at, done, link = heapq.heappop(queue)
            one = n - len(out) == 2  # then only the cheapest of those that wait can still be wanted
            while at:  # on to the start along the cheapest edge; the others wait
                edges = into[at]
                if len(edges) > 1:
                    edges.sort()
                    if not one:
                        for total, start, ids, cost in edges[1:]:
                            order += 1
                            heapq.heappush(queue, (total + done, order, start, done + cost, (ids, link)))
                    elif not queue or edges[1][0] + done < queue[0][0]:
                        total, start, ids, cost = edges[1]
                        queue = [(total + done, 0, start, done + cost, (ids, link))]
                _, at, ids, cost = edges[0]
                done, link = done + cost, (ids, link)
            ids = []
            while link is not None:
                ids += link[0]
                link = link[1]
            out.append((done, tuple(ids)))
            if len(out) == n:
                break
        return out

    def nbest(self, text: str | None, n: int) -> list[tuple[float, bytes]]:
        """Up to n (score, ids as little-endian 32-bit bytes) of a text, best first."""
        if not text:
            return [(0.0, b"")]
        units = self.units.findall(MARK + text.replace(" ", MARK))
        self.known.turn()
        found = list(map(self.known.__getitem__, units))
        ids = [f[1] for f in found]
        cost = math.fsum([f[0] for f in found])
        losses = [f[2] for f in found] if n > 1 else ()
        picks: list[tuple[float, dict[int, bytes]]] = [(0.0, {})]
        if n > 1:
            # only the n - 1 units with the least loss can differ from their best in the n best texts
            order = heapq.nsmallest(n - 1, range(len(units)), key=losses.__getitem__) if n > 2 else [losses.index(min(losses))]
            for i in order:
                mine = self.unit_nbest(units[i], n)
                steps = [(c - mine[0][0], _bytes(x)) for c, x in mine[1:]]
                picks = heapq.nsmallest(n, [*picks, *((loss + more, {**p, i: x}) for loss, p in picks for more, x in steps)], key=lambda x: x[0])
        return [(-cost - loss, b"".join([pick.get(i, x) for i, x in enumerate(ids)] if pick else ids)) for loss, pick in picks]

    def decode(self, ids: list[int]) -> str:
        text = b"".join(map(self.raw.__getitem__, ids)).decode("utf-8", "replace")
        return text[1:] if text[:1] == " " else text


_loaded: dict[tuple[str, str], Pieces] = {}


def pieces_of(path: str, scores: str = "zipf") -> Pieces:
    if (path, scores) not in _loaded:
        _loaded[path, scores] = Pieces(path, scores)
    return _loaded[path, scores]


def encode_nbest(docs: DataFrame, model_path: str, n: int = 2, scores: str = "zipf", decode: bool = False, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document and segmentation: id_col, rank (1 is best), score, n_pieces, ids (little-endian 32-bit); with `decode` also decoded_text, from the ids."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pieces = pieces_of(model_path, scores)
        gc.disable()  # nothing here is cyclic; walking the dictionaries again and again takes half the time
        for batch in batches:
            for a in range(0, batch.num_rows, 100):  # no list holds a whole batch's texts
                keys, texts = (c.to_pylist() for c in batch.slice(a, 100).columns)
                rows = [(key, r + 1, s, len(ids) // 4, ids) for key, t in zip(keys, texts, strict=True) for r, (s, ids) in enumerate(pieces.nbest(t, n))]
                cols = [pa.array(c, k) for c, k in zip(zip(*rows, strict=True), (pa.int64(), pa.int32(), pa.float64(), pa.int64(), pa.binary()), strict=True)]
                if decode:
                    cols.append(pa.array([pieces.decode(np.frombuffer(r[4], "<u4").tolist()) for r in rows], pa.string()))
                yield pa.RecordBatch.from_arrays(cols, ["id", "rank", "score", "n_pieces", "ids", "decoded_text"][: len(cols)])

    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    kinds = "id long, rank int, score double, n_pieces long, ids binary" + ", decoded_text string" * decode
    return rows.mapInArrow(run, kinds).withColumnRenamed("id", id_col)


def decode_pieces(encoded: DataFrame, model_path: str, ids_col: str = "ids") -> DataFrame:
    """encoded with decoded_text for its ids."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pieces = pieces_of(model_path)
        at = names.index(ids_col)
        for batch in batches:
            for a in range(0, batch.num_rows, 200):
                part = batch.slice(a, 200)
                texts = [None if b is None else pieces.decode(np.frombuffer(b, "<u4").tolist()) for b in part.column(at).to_pylist()]
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(texts, pa.string())], [*names, "decoded_text"])

    encoded = encoded.drop("decoded_text")
    names = list(encoded.columns)
    return encoded.mapInArrow(run, T.StructType([*encoded.schema.fields]).add("decoded_text", "string"))
