"""Vectorised splitting of texts into pieces, and a bounded cache from pieces to token ids.

A batch of texts becomes one array of code points. Piece boundaries follow from the classes
of neighbouring characters, and each piece gets a 64-bit key from prefix sums, so the cost
per character is a few array passes and no Python object. The key of a piece is
sum(R[c_i] * P^i) mod 2^64 with a random table R, mixed with its length; two different pieces
among n share a key with probability about n^2 / 2^65 (under 10^-6 for five million pieces).
Texts with a character outside the tables take the library's own path, whole.
"""

from __future__ import annotations

import unicodedata
from collections.abc import Callable, Iterator

import numpy as np

TABLE = 0x2100
LETTER, NUMBER, OTHER, SPACE, FOREIGN = 0, 1, 2, 3, 9
#: Characters that are handled per array pass; longer texts are cut at places no piece crosses.
WINDOW = 400_000
_P = np.uint64(0x9E3779B97F4A7C15)
_P_INV = np.uint64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))
_WS = {9, 10, 11, 12, 13, 32, 0x85, 0xA0}


def _class_of(c: int) -> int:
    if c in _WS:
        return SPACE
    if c >= 0x250 and not (0x2010 <= c <= 0x2027 or 0x2030 <= c <= 0x205E or 0x20A0 <= c <= 0x20BF):
        return FOREIGN
    kind = unicodedata.category(chr(c))
    return LETTER if kind[0] == "L" else NUMBER if kind[0] == "N" else OTHER


_tables: dict[str, np.ndarray] = {}


def tables() -> dict[str, np.ndarray]:
    if not _tables:
        cls = np.array([_class_of(c) for c in range(TABLE)], np.uint8)
        low = np.arange(TABLE, dtype=np.uint32)
        for c in range(TABLE):
            s = chr(c).lower()
            if cls[c] != FOREIGN and len(s) == 1 and ord(s) < TABLE:
                low[c] = ord(s)
        cls_low = cls.copy()
        cls_low[0x130] = FOREIGN  # lower case has two characters
        rng = np.random.default_rng(20240601)
        power = np.ones(WINDOW + 1, np.uint64)
        inverse = np.ones(WINDOW + 1, np.uint64)
        with np.errstate(over="ignore"):
            power[1:] = _P
            np.multiply.accumulate(power, out=power)
            inverse[1:] = _P_INV
            np.multiply.accumulate(inverse, out=inverse)
        _tables.update(cls=cls, cls_low=cls_low, low=low, r=rng.integers(1, 2**63, TABLE, dtype=np.uint64) * np.uint64(2) + np.uint64(1), power=power, inverse=inverse)
    return _tables


def mix(h: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit words that spreads every input bit."""
    with np.errstate(over="ignore"):
        h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return h ^ (h >> np.uint64(31))


def span_keys(cp: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """64-bit keys of cp[start:end]; never 0."""
    t = tables()
    if len(cp) > WINDOW:
        with np.errstate(over="ignore"):
            power = np.multiply.accumulate(np.concatenate([np.ones(1, np.uint64), np.full(len(cp), _P)]))
            inverse = np.multiply.accumulate(np.concatenate([np.ones(1, np.uint64), np.full(len(cp), _P_INV)]))
    else:
        power, inverse = t["power"], t["inverse"]
    with np.errstate(over="ignore"):
        c = np.zeros(len(cp) + 1, np.uint64)
        np.cumsum(t["r"][cp] * power[: len(cp)], out=c[1:])
        h = (c[end] - c[start]) * inverse[start]
        return mix(h + (end - start).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93)) | np.uint64(1)


def windows(text: str) -> list[str]:
    """Parts of a text that concatenate to it, cut where a run of white space begins."""
    if len(text) <= WINDOW:
        return [text]
    out, at = [], 0
    while len(text) - at > WINDOW:
        cut = next((i for i in range(at + WINDOW - 1, at + 1, -1) if text[i] in " \n\t" and not text[i - 1].isspace()), 0)
        if not cut:
            return [text]
        out.append(text[at:cut])
        at = cut
    return [*out, text[at:]]


def pieces_with_spaces(cp: np.ndarray, first: np.ndarray, cls: np.ndarray) -> np.ndarray:
    """Start flags of pieces under the pattern that keeps one leading space; first marks texts' first characters."""
    n = len(cp)
    last = np.ones(n, bool)
    last[:-1] = first[1:]
    change = first.copy()
    change[1:] |= cls[1:] != cls[:-1]
    ws = cls == SPACE
    after_space = np.zeros(n, bool)
    after_space[1:] = (cp[:-1] == 32) & ~first[1:]
    start = change & ~(~ws & after_space)
    next_solid = np.zeros(n, bool)
    next_solid[:-1] = ~ws[1:]
    start |= ws & next_solid & ~last
    return _contractions(cp, first, cls, start)


def pieces_of_words(cp: np.ndarray, first: np.ndarray, cls: np.ndarray) -> np.ndarray:
    """Start flags under the pattern of letter runs, single digits and runs of others (white space pieces included)."""
    change = first.copy()
    change[1:] |= cls[1:] != cls[:-1]
    return _contractions(cp, first, cls, change | (cls == NUMBER))


def _contractions(cp: np.ndarray, first: np.ndarray, cls: np.ndarray, start: np.ndarray) -> np.ndarray:
    n = len(cp)
    for i in np.nonzero((cp == 39) & start)[0]:
        two = [int(cp[j]) if j < n and not first[i + 1 : j + 1].any() else 0 for j in (i + 1, i + 2)]
        if two[0] and chr(two[0]) in "stmd":
            size = 2
        elif two[1] and chr(two[0]) + chr(two[1]) in ("re", "ve", "ll"):
            size = 3
        else:
            continue
        start[i + 1 : i + size] = False
        if i + size < n and not first[i + size] and cls[i + size] == LETTER:
            start[i + size] = True
    return start


class KeyTable:
    """Open-addressing map from 64-bit keys to positions, on arrays of a fixed size."""

    def __init__(self, bits: int = 22) -> None:
        self.mask = np.uint64((1 << bits) - 1)
        self.keys = np.zeros(1 << bits, np.uint64)
        self.vals = np.zeros(1 << bits, np.int32)

    def find(self, keys: np.ndarray) -> np.ndarray:
        """Positions, -1 for keys that are absent."""
        out = np.full(len(keys), -1, np.int32)
        todo = np.arange(len(keys))
        at = (keys >> np.uint64(20)) & self.mask
        k = keys
        while len(todo):
            seen = self.keys[at]
            hit = seen == k
            out[todo[hit]] = self.vals[at[hit]]
            go = ~hit & (seen != 0)
            todo, k, at = todo[go], k[go], (at[go] + np.uint64(1)) & self.mask
        return out

    def add(self, keys: np.ndarray, vals: np.ndarray) -> None:
        """Insert distinct keys that are absent."""
        at = (keys >> np.uint64(20)) & self.mask
        while len(keys):
            free = self.keys[at] == 0
            self.keys[at[free]] = keys[free]
            won = free & (self.keys[at] == keys)
            self.vals[at[won]] = vals[won]
            keys, vals, at = keys[~won], vals[~won], (at[~won] + np.uint64(1)) & self.mask


def ragged(pool: np.ndarray, off: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Concatenation of pool[off:off+size] over all rows."""
    total = int(size.sum())
    ends = np.cumsum(size)
    at = np.arange(total) + np.repeat(off - (ends - size), size)
    return pool[at]


class PieceEncoder:
    """Token ids of texts: cached ids for known pieces, the given encoder for new ones.

    encode(list of pieces) gives a list of id lists; whole(text) gives the ids of a text outside
    the tables or with one of marks in it. The cache holds at most max_pieces pieces and starts anew when full, so a
    worker's memory stays bounded whatever the vocabulary of the corpus.
    """

    def __init__(self, encode: Callable, whole: Callable, style: str, marks: tuple[str, ...] = (), max_pieces: int = 2_000_000) -> None:
        self.encode, self.whole, self.style, self.marks, self.max_pieces = encode, whole, style, marks, max_pieces
        self.reset()

    def reset(self) -> None:
        self.table = KeyTable()
        self.off = np.zeros(1, np.int64)
        self.pool = np.zeros(1 << 16, np.uint32)
        self.n = self.used = 0

    def _learn(self, keys: np.ndarray, words: list[str]) -> None:
        for k in range(0, len(words), 4096):
            ids = self.encode(words[k : k + 4096])
            size = np.fromiter(map(len, ids), np.int64, len(ids))
            flat = np.fromiter((x for y in ids for x in y), np.uint32, int(size.sum()))
            while self.used + len(flat) > len(self.pool):
                self.pool = np.concatenate([self.pool, np.zeros(len(self.pool), np.uint32)])
            self.pool[self.used : self.used + len(flat)] = flat
            if self.n + len(ids) + 1 > len(self.off):
                self.off = np.concatenate([self.off, np.zeros(max(len(ids), len(self.off)) + 1, np.int64)])
            self.off[self.n + 1 : self.n + len(ids) + 1] = self.used + np.cumsum(size)
            self.table.add(keys[k : k + 4096], np.arange(self.n, self.n + len(ids), dtype=np.int32))
            self.n += len(ids)
            self.used += len(flat)

    def _window(self, parts: list[str]) -> list[np.ndarray]:
        text = "".join(parts)
        cp = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
        t = tables()
        size = np.fromiter(map(len, parts), np.int64, len(parts))
        bound = np.concatenate([[0], np.cumsum(size)])
        if self.style == "words":
            cp = t["low"][cp]
        cls = t["cls"][cp]
        first = np.zeros(len(cp), bool)
        first[bound[:-1][size > 0]] = True
        start = (pieces_of_words if self.style == "words" else pieces_with_spaces)(cp, first, cls)
        begin = np.nonzero(start)[0]
        end = np.append(begin[1:], len(cp))
        if self.style == "words":
            solid = cls[begin] != SPACE
            begin, end = begin[solid], end[solid]
        keys = span_keys(cp, begin, end)
        at = self.table.find(keys)
        if (at < 0).any():
            new, where = np.unique(keys[at < 0], return_index=True)
            if self.n + len(new) > self.max_pieces and self.n:
                self.reset()
                new, where = np.unique(keys, return_index=True)
                pick = where
            else:
                pick = np.nonzero(at < 0)[0][where]
            if self.style == "words":
                text = cp.astype("<u4").tobytes().decode("utf-32-le", "surrogatepass")
            self._learn(new, [text[i:j] for i, j in zip(begin[pick].tolist(), end[pick].tolist())])
            at = self.table.find(keys)
        lens = (self.off[at + 1] - self.off[at]).astype(np.int64)
        flat = ragged(self.pool, self.off[at], lens)
        per = np.concatenate([[0], np.cumsum(lens)])
        cut = per[np.searchsorted(begin, bound)]
        return [flat[i:j] for i, j in zip(cut[:-1].tolist(), cut[1:].tolist())]

    def texts(self, texts: list[str]) -> Iterator[np.ndarray]:
        """The ids of each text, in order."""
        cls = tables()["cls_low" if self.style == "words" else "cls"]
        pending: list[tuple[int, list[str]]] = []
        held = 0

        def flush() -> Iterator[np.ndarray]:
            parts = [p for _, ps in pending for p in ps]
            got = iter(self._window(parts) if parts else [])
            for whole_id, ps in pending:
                if whole_id >= 0:
                    yield np.asarray(self.whole(texts[whole_id]), np.uint32)
                else:
                    rows = [next(got) for _ in ps]
                    yield rows[0] if len(rows) == 1 else np.concatenate(rows)

        for i, text in enumerate(texts):
            if any(m in text for m in self.marks):
                pending.append((i, []))
                continue
            if not text.isascii():
                cp = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
                if cp.max() >= TABLE or (cls[cp] == FOREIGN).any():
                    pending.append((i, []))
                    continue
            ps = windows(text)
            if len(ps) > 1:
                yield from flush()
                pending, held = [], 0
                yield np.concatenate([self._window([p])[0] for p in ps])
                continue
            pending.append((-1, ps))
            held += len(text)
            if held >= WINDOW // 2:
                yield from flush()
                pending, held = [], 0
        yield from flush()
