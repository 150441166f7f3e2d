"""Fast exact tokenisation of whole texts with a tokenizers file.

A text is cut before every single space or line feed that stands between two other characters. No rule of the supported
pre-tokenizers reads or joins across such a place, so the pieces' ids, in a row, are the text's ids. Pieces repeat
(they are mostly words), so each is encoded once per worker while a bounded dictionary holds it. Texts in which the
cut would not be exact (special-token strings) go through the tokenizer whole.
"""

from __future__ import annotations

import itertools
import os
import re

import numpy as np

EDGE = re.compile(r"(?<=\S)[ \n](?=\S)")
#: White space other than space and line feed; a text that holds any is cut with more care.
ODD_ASCII = "\t\v\f\r\x1c\x1d\x1e\x1f\0"
ODD_WIDE = "\x85\xa0\u1680\u2000\u2001\u2002\u2003\u2004\u2005\u2006\u2007\u2008\u2009\u200a\u2028\u2029\u202f\u205f\u3000"
MARKS = (".", ",", ";", ":", "!", "?")
FIRST = "\0"  # before the key of a piece that is not preceded by a space or line feed


def public_path(name: str) -> str:
    from wavegrid import _tokenizer_assets

    return _tokenizer_assets.path(name)


class _Numbers(dict):
    """Gives new keys the next number and remembers them."""

    def __init__(self):
        super().__init__()
        self.fresh: list[str] = []

    def __missing__(self, key: str) -> int:
        n = self[key] = len(self)
        self.fresh.append(key)
        return n


class PieceCache:
    """ids of texts as numpy arrays; flat memory: ids of all pieces in one array, addressed by piece number.

    The key of a piece is the piece without its leading space; a leading line feed stays; any other piece gets FIRST.
    """

    def __init__(self, path: str, limit: int = 700_000, limit_chars: int = 8_000_000):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.marks = sorted({t.content[:2] for t in self.tokenizer.get_added_tokens_decoder().values()})
        self.limit, self.limit_chars = limit, limit_chars
        one = lambda text: self.tokenizer.pre_tokenizer.pre_tokenize_str(text)
        self.keeps_space = any(p.startswith(one("a b")[1][0][:-1]) and len(p) > 1 for p, _ in one("a b")[1:])
        # how the byte-level step writes each byte, read off the tokenizer itself
        self.space, self.feed = (one("a b")[1][0][:-1], one("a\nb")[1][0]) if self.keeps_space else ("", "")
        self.letters = {}
        for high in (0xC2, 0xC3):
            for low in range(0x80, 0xC0):
                char = bytes((high, low)).decode()
                if char.isalpha():
                    self.letters |= dict(zip((high, low), "".join(p for p, _ in one(char)), strict=True))
        self.clear()

    def clear(self) -> None:
        self.number = _Numbers()
        self.flat = np.zeros(1 << 16, np.uint32)
        self.start = np.zeros(1 << 12, np.int64)  # of each piece, and the end
        self.pieces = self.used = self.chars = 0

    def _append(self, flat: np.ndarray, lens: np.ndarray) -> None:
        need, more = self.used + len(flat), self.pieces + len(lens)
        if need > len(self.flat):
            self.flat = np.concatenate([self.flat[: self.used], np.zeros(need, np.uint32)])
        if more + 1 > len(self.start):
            self.start = np.concatenate([self.start[: self.pieces + 1], np.zeros(more, np.int64)])
        self.flat[self.used : need] = flat
        self.start[self.pieces + 1 : more + 1] = self.used + np.cumsum(lens)
        self.used, self.pieces = need, more

    def _plain(self, key: str) -> list[str] | None:
        """The pre-tokens of a word of Latin letters and perhaps one mark after it, as the model takes them; else None."""
        lead = key[0]
        word = key[1:] if lead in "\0\n" else key
        mark = word[-1:] if word[-1:] in MARKS else ""
        word = word[:-1] if mark else word
        if not word.isalpha():
            return None
        if not word.isascii():
            if max(word) >= "\u0100":
                return None
            word = (word if self.keeps_space else word.lower()).encode().decode("latin-1").translate(self.letters)
        elif not self.keeps_space:
            word = word.lower()
        if self.keeps_space and lead not in "\0\n":
            word = self.space + word
        out = [word, mark] if mark else [word]
        return [self.feed, *out] if self.keeps_space and lead == "\n" else out

    def _learn(self) -> None:
        """Encodes the new pieces: plain words by the tokenizer's model alone, others by the whole tokenizer."""
        fresh, self.number.fresh = self.number.fresh, []
        self.chars += sum(map(len, fresh))
        ids: list[list[int] | None] = []
        other: list[str] = []
        model = self.tokenizer.model.tokenize
        for key in fresh:
            parts = self._plain(key)
            if parts is None:
                other.append(key[1:] if key[0] == FIRST else key if key[0] == "\n" else " " + key)
                ids.append(None)
            elif len(parts) == 1:
                ids.append([t.id for t in model(parts[0])])
            else:
                ids.append([t.id for p in parts for t in model(p)])
        rest = iter(self.tokenizer.encode_batch_fast(other, add_special_tokens=False))
        ids = [next(rest).ids if i is None else i for i in ids]
        lens = np.fromiter(map(len, ids), np.int64, len(ids))
        self._append(np.fromiter(itertools.chain.from_iterable(ids), np.uint32, int(lens.sum())), lens)

    def _keys(self, text: str) -> list[str] | None:
        """None: the text must be encoded whole."""
        for m in self.marks:
            if m in text:
                return None
        odd = "  " in text or " \n" in text or "\n " in text or "\n\n" in text or text[0] in " \n" or text[-1] in " \n"
        if not odd:
            odd = any(map(text.__contains__, ODD_ASCII)) or not text.isascii() and any(map(text.__contains__, ODD_WIDE))
        if odd:
            cuts = [0, *(m.start() for m in EDGE.finditer(text)), len(text)]
            return [FIRST + text[a:b] for a, b in zip(cuts, cuts[1:], strict=False)]
        keys = text.replace("\n", " \n").split(" ")
        keys[0] = FIRST + keys[0]
        return keys

    def encode(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts in a row, number of ids of each text)."""
        if len(self.number) > self.limit or self.chars > self.limit_chars:
            self.clear()
        keys: list[str] = []
        sizes = np.zeros(len(texts), np.int64)
        whole: dict[int, np.ndarray] = {}
        for i, text in enumerate(texts):
            if not text:
                continue
            own = self._keys(text)
            if own is None:
                whole[i] = np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, np.uint32)
            else:
                sizes[i] = len(own)
                keys += own
        at = np.fromiter(map(self.number.__getitem__, keys), np.int64, len(keys))
        if self.number.fresh:
            self._learn()
        lens = self.start[at + 1] - self.start[at]
        ends = np.cumsum(lens)
        flat = self.flat[np.repeat(self.start[at] - (ends - lens), lens) + np.arange(int(ends[-1]) if len(ends) else 0)]
        bounds = np.concatenate([[0], ends])[np.concatenate([[0], np.cumsum(sizes)])]
        counts = np.diff(bounds)
        if whole:
            parts = np.split(flat, bounds[1:-1])
            for i, ids in whole.items():
                parts[i], counts[i] = ids, len(ids)
            flat = np.concatenate(parts)
        return flat, counts


_caches: dict[str, PieceCache] = {}


def cache_for(path: str) -> PieceCache:
    """One per worker process and file."""
    if path not in _caches:
        _caches[path] = PieceCache(path)
    return _caches[path]


def encode_in_parts(path: str, texts: list[str | None], tail: int | None = None, most_chars: int = 2_000_000):
    """Yields (first, last, flat ids, lengths) for runs of texts of bounded size; tail, if given, ends every text."""
    cache, a = cache_for(path), 0
    while a < len(texts):
        b, chars = a, 0
        while b < len(texts) and (b == a or chars + len(texts[b] or "") <= most_chars):
            chars += len(texts[b] or "")
            b += 1
        flat, counts = cache.encode(texts[a:b])
        if tail is not None:
            flat = np.insert(flat, np.cumsum(counts), np.uint32(tail))
            counts = counts + 1
        yield a, b, flat, counts
        a = b
