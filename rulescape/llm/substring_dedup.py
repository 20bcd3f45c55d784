"""Substring deduplication of word sequences by recompression.

Rounds of recompression give words, then runs, then pairs new names: a maximal run of one symbol becomes a symbol, then
symbols of a random left class followed by one of the right class become a pair symbol.  A name is a hash of what it
stands for, so all tasks of all executors give equal content equal names without asking each other.  Whether a symbol
forms depends on its own words and a few beside them, its *support*; a window that holds the support of a symbol
holds the symbol wherever the window occurs.  Each window's anchor is its symbol with the least name on the highest
level that has one (with none at all: the window itself), and shared anchors reveal repeats.  These are verified by two
independent hashes of the whole phrase, or, for phrases that agree in part, on the words themselves.

Defined results: words are what lies between ASCII white space, unchanged; a null text has none; rows with a null id
take no part; rows that repeat an id are one document's texts.  Other columns are ignored, whatever their names.
"""

from __future__ import annotations

import numpy as np
import xxhash
from pyspark.sql import DataFrame

from .repeats import MIX1, MIX2, Parser, RangeHash, covered_by_lesser, mix

PLACE = 28
#: Words whose codes a worker remembers.
REMEMBERED = 400_000

_U = np.uint64


class _Codes(dict):
    def __missing__(self, word: bytes) -> int:
        if len(self) > REMEMBERED:
            self.clear()
        code = self[word] = xxhash.xxh3_64_intdigest(word) or 1
        return code


class _Level:
    """Symbols in order: names, tokens covered, and supports; name 0 parts the pieces and never joins anything."""

    def __init__(self, names: np.ndarray, low: np.ndarray, high: np.ndarray) -> None:
        self.names, self.low, self.high = names, low, high

    def runs(self) -> _Level:
        names = self.names
        fresh = np.append(True, (np.diff(names) != 0) | (names[1:] == 0))
        first = np.flatnonzero(fresh)
        length = np.diff(np.append(first, len(names)))
        named = np.where(length > 1, mix(names[first] + length.astype(np.uint64) * MIX2), names[first])
        # That a run ends shows in the symbols beside it.
        before = np.maximum(first - 1, 0)
        after = np.minimum(first + length, len(names) - 1)
        return _Level(named, self.low[before], self.high[after])

    def pairs(self, salt: int) -> _Level:
        names = self.names
        right = (mix(names + _U(salt * int(MIX1) % (1 << 64))) >> _U(40) & _U(1)).astype(bool)
        real = names != 0
        opens = np.append(~right[:-1] & right[1:] & real[:-1] & real[1:], False)
        closes = np.append(False, opens[:-1])
        first = np.flatnonzero(~closes)
        joined = opens[first]
        following = np.minimum(first + 1, len(names) - 1)
        named = np.where(joined, mix(names[first] * MIX1 + mix(names[following]) + _U(salt)), names[first])
        # A pair shows by itself; a single left one by what follows, a single right one by what precedes.
        low = np.where(~joined & right[first], self.low[np.maximum(first - 1, 0)], self.low[first])
        high = np.where(joined | ~right[first], self.high[following], self.high[first])
        return _Level(named, low, high)


class WordPhrases(Parser):
    def __init__(self, window: int = 13, rounds: int = 2) -> None:
        self.window, self.rounds = window, rounds
        self.hashes = RangeHash(0x5851F42D4C957F2D), RangeHash(0x2545F4914F6CDD1D)
        self.codes = _Codes()

    def tokens(self, text: bytes) -> list[bytes]:
        return text.split()  # ASCII white space only

    def phrases(self, pieces: list[list[bytes]]) -> dict[str, np.ndarray]:
        window = self.window
        lengths = np.array([len(p) for p in pieces])
        ends = np.cumsum(lengths + 1)  # a parting symbol before the first piece and after each
        firsts = ends - lengths
        n = int(ends[-1]) + 1
        names = np.zeros(n, dtype=np.uint64)
        code = self.codes.__getitem__
        for piece, first in zip(pieces, firsts, strict=True):
            names[first : first + len(piece)] = np.fromiter(map(code, piece), dtype=np.uint64, count=len(piece))
        spot = np.arange(n)
        level = _Level(names, spot, spot + 1)
        levels = []
        for number in range(self.rounds):
            level = level.runs().pairs(number + 1)
            levels.append(level)
        counts = lengths - window + 1
        total = int(counts.sum())
        at = np.arange(total) + np.repeat(firsts - (np.cumsum(counts) - counts), counts)
        anchor = np.full(total, -1, dtype=np.int64)
        low, high = np.zeros(total, dtype=np.int64), np.zeros(total, dtype=np.int64)
        base = 0
        open_ = np.arange(total)
        for level in reversed(levels):
            symbol = self._least_inside(level, at[open_], n)
            got = symbol >= 0
            where = open_[got]
            anchor[where] = symbol[got] + base
            low[where], high[where] = level.low[symbol[got]], level.high[symbol[got]]
            base += len(level.names)
            open_ = open_[~got]
            if not len(open_):
                break
        anchor[open_] = base + open_
        low[open_], high[open_] = at[open_], at[open_] + window
        fresh = np.append(True, (np.diff(anchor) != 0) | (np.diff(at) != 1))
        first = np.flatnonzero(fresh)
        count = np.diff(np.append(first, total))
        start, low, high = at[first], low[first], high[first]
        piece = np.searchsorted(ends, start, side="right")
        sums = [h.sums(mix(names * m)) for h, m in zip(self.hashes, (MIX1, MIX2), strict=True)]
        side = (window - (high - low) + 1) // 2
        stop = start + count - 1 + window

        def half(a: np.ndarray, b: np.ndarray) -> np.ndarray:
            inside = (a >= firsts[piece]) & (b <= ends[piece])
            out = np.zeros(len(a), dtype=np.uint64)
            out[inside] = (self.hashes[0].of(sums[0], a[inside], b[inside]) >> _U(32)) | _U(1)
            return out

        near = np.clip(low - side - start + 1, 0, count)
        return {
            "piece": piece, "start": start - firsts[piece], "n": count, "near": near,
            "left": np.where(near > 0, half(low - side, high), _U(0)), "right": np.where(near < count, half(low, high + side), _U(0)),
            "whole": self.hashes[1].of(sums[1], start, stop), "check": self.hashes[0].of(sums[0], start, stop),
        }

    def _least_inside(self, level: _Level, at: np.ndarray, n: int) -> np.ndarray:
        """For windows at these places: the symbol of the level with the least name among those whose support they hold, or -1."""
        # Supports move on with the symbols, so those inside a window are a range of symbols.
        before = np.cumsum(np.bincount(level.low, minlength=n + 1))  # symbols with low <= x
        within = np.cumsum(np.bincount(level.high, minlength=n + self.window + 2))  # symbols with high <= x
        a = np.where(at > 0, before[at - 1], 0)
        b = within[at + self.window]
        size = np.clip(b - a, 0, None)
        values = (mix(level.names) & ~_U((1 << PLACE) - 1)) | np.arange(len(level.names), dtype=np.uint64)
        out = np.full(len(at), -1, dtype=np.int64)
        tables, width = [values], 1
        while 2 * width <= int(size.max(initial=0)):
            last = tables[-1]
            tables.append(np.minimum(last[:-width], last[width:]))
            width *= 2
        for k, table in enumerate(tables):
            mine = np.flatnonzero((size >= 1 << k) & (size < 2 << k))
            if len(mine):
                best = np.minimum(table[a[mine]], table[b[mine] - (1 << k)])
                out[mine] = (best & _U((1 << PLACE) - 1)).astype(np.int64)
        return out

    def content(self, tokens: list[bytes], start: int, stop: int) -> bytes:
        return b" ".join(tokens[start:stop])

    def in_lesser(self, docs: np.ndarray, counts: np.ndarray, contents: list[bytes], shift: int) -> np.ndarray:
        window = self.window
        owner = np.repeat(docs >> shift, counts)
        words = [c.split(b" ") for c in contents]
        codes = np.fromiter((self.codes[w] for ws in words for w in ws), dtype=np.uint64)
        firsts = np.cumsum([0, *map(len, words)])[:-1]
        at = np.arange(len(owner)) + np.repeat(firsts - (np.cumsum(counts) - counts), counts)
        code = self.hashes[0].of(self.hashes[0].sums(mix(codes * MIX1)), at, at + window)
        order = np.argsort(code, kind="stable")
        same = np.diff(code[order]) == 0
        again = np.flatnonzero(np.append(same, False) | np.append(False, same))
        covered = np.zeros(len(owner), dtype=bool)
        content_of = np.repeat(np.arange(len(words)), counts)
        first_of = np.repeat(np.cumsum(counts) - counts, counts)
        lowest: dict[bytes, int] = {}
        keys = []
        for w in order[again].tolist():  # verified on the words themselves
            ws = words[content_of[w]]
            i = w - first_of[w]
            key = b" ".join(ws[i : i + window])
            keys.append((w, key))
            doc = int(owner[w])
            if lowest.get(key, doc) >= doc:
                lowest[key] = doc
        for w, key in keys:
            covered[w] = lowest[key] < owner[w]
        return covered

    def kept(self, tokens: list[bytes], covered: np.ndarray) -> bytes:
        if not covered.any():
            return b" ".join(tokens)
        return b" ".join([w for w, gone in zip(tokens, covered.tolist(), strict=True) if not gone])


def remove_repeated_words(docs: DataFrame, window: int = 13, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_words, n_removed, n_spans, kept_sha256: every word covered by a window that also starts in a lesser document goes."""
    return covered_by_lesser(docs, WordPhrases(window), id_col, text_col).withColumnRenamed("n_tokens", "n_words")
