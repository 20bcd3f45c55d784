"""Suffix-array deduplication of byte strings by prefix-free parsing.

A rolling hash of a few bytes slides over every text; its least value within each window's reach is a trigger, and
triggers cut the text into overlapping phrases.  Equal phrases are one dictionary entry with a list of places, so highly
repetitive text becomes a short dictionary and a parse of phrase numbers (here: the phrases' hashes), and only entries
that share a trigger and half a window with a different entry need a look at their bytes: the suffixes of those entries
are sorted into one suffix array per shard, neighbours that agree for a whole window are equal windows, and each
entry's places say which documents hold them.  The shards together are the corpus order, up to the window's length.

Defined results: a null text is empty; matches never cross documents; rows with a null id take no part; rows that repeat
an id are one document's texts, none of them lesser than the other.  Other columns are ignored, whatever their names.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame

from .repeats import CHUNK, COMPARE, MIX1, Parser, RangeHash, _slices, covered_by_lesser, mix

#: Bytes under the rolling hash; bits that hold a place beside a hash.
GRAM, PLACE = 8, 28

_U = np.uint64


class BytePhrases(Parser):
    def __init__(self, window: int = 50) -> None:
        if window < GRAM + 2:
            raise ValueError("the window must be longer than the rolling hash")
        self.window = window
        table = np.random.default_rng(17).integers(1, 1 << 63, size=(2, 256), dtype=np.uint64)
        self.tables = table * _U(2) + _U(1)
        self.hashes = RangeHash(0x5851F42D4C957F2D), RangeHash(0x2545F4914F6CDD1D)

    def tokens(self, text: bytes) -> bytes:
        return text

    def phrases(self, pieces: list[bytes]) -> dict[str, np.ndarray]:
        window, reach = self.window, self.window - GRAM + 1
        lengths = np.array([len(p) for p in pieces])
        ends = np.cumsum(lengths)
        firsts = ends - lengths
        raw = b"".join(pieces)
        n = len(raw)
        padded = raw + b"\0" * 32
        eight = np.empty(n + 8, dtype=np.uint64)
        for k in range(8):
            part = np.frombuffer(padded, dtype="<u8", offset=k, count=(n + 32 - k) // 8)
            eight[k::8] = part[: len(eight[k::8])]
        gram = mix(eight[:n] * MIX1)
        low = _U((1 << PLACE) - 1)
        least = (gram & ~low) | np.arange(n, dtype=np.uint64)
        width = 1
        while 2 * width <= reach:
            least = np.minimum(least[:-width], least[width:]) if len(least) > width else least[:0]
            width *= 2
        if reach > width:
            least = np.minimum(least[: len(least) - (reach - width)], least[reach - width :]) if len(least) > reach - width else least[:0]
        # Windows inside one piece, in order.
        counts = lengths - window + 1
        total = int(counts.sum())
        at = np.arange(total) + np.repeat(firsts - (np.cumsum(counts) - counts), counts)
        place = (least[at] & low).astype(np.int64)
        fresh = np.append(True, (np.diff(place) != 0) | (np.diff(at) != 1))
        first = np.flatnonzero(fresh)
        count = np.diff(np.append(first, total))
        start, trigger = at[first], place[first]
        piece = np.searchsorted(ends, start, side="right")
        points = np.frombuffer(raw, dtype=np.uint8)
        sums = [h.sums(t[points]) for h, t in zip(self.hashes, self.tables, strict=True)]
        side = -(-(window - GRAM) // 2)
        stop = start + count - 1 + window

        def half(a: np.ndarray, b: np.ndarray) -> np.ndarray:
            inside = (a >= firsts[piece]) & (b <= ends[piece])
            out = np.zeros(len(a), dtype=np.uint64)
            out[inside] = (self.hashes[0].of(sums[0], a[inside], b[inside]) >> _U(32)) | _U(1)
            return out

        near = np.clip(trigger - side - start + 1, 0, count)
        return {
            "piece": piece, "start": start - firsts[piece], "n": count, "near": near,
            "left": np.where(near > 0, half(trigger - side, trigger + GRAM), _U(0)), "right": np.where(near < count, half(trigger, trigger + GRAM + side), _U(0)),
            "whole": self.hashes[1].of(sums[1], start, stop), "check": self.hashes[0].of(sums[0], start, stop),
        }

    def content(self, tokens: bytes, start: int, stop: int) -> bytes:
        return tokens[start:stop]

    def in_lesser(self, docs: np.ndarray, counts: np.ndarray, contents: list[bytes], shift: int) -> np.ndarray:
        window = self.window
        raw = np.frombuffer(b"".join(contents), dtype=np.uint8)
        lengths = np.array([len(c) for c in contents])
        firsts, before = np.cumsum(lengths) - lengths, np.cumsum(counts) - counts
        code = np.empty(int(counts.sum()), dtype=np.uint64)
        for a, b in _slices(np.ones(len(contents), bool), lengths, CHUNK):
            sums = self.hashes[0].sums(self.tables[0][raw[firsts[a] : firsts[b - 1] + lengths[b - 1]]])
            of = np.repeat(np.arange(a, b), counts[a:b])
            at = np.arange(before[a], before[a] + len(of)) - before[of] + firsts[of] - firsts[a]
            code[before[a] : before[a] + len(of)] = self.hashes[0].of(sums, at, at + window)
        # Only windows whose hash comes again can be equal to another.
        order = np.argsort(code, kind="stable")
        code = code[order]
        same = np.diff(code) == 0
        many = np.append(same, False) | np.append(False, same)
        again, code = order[many], code[many]
        covered = np.zeros(len(order), dtype=bool)
        del order, same, many
        # The suffix array of these, to the window's depth, hash by hash: eight bytes at a time, from the last to the first.
        words = -(-window // 8)
        padded = np.append(raw, np.zeros(8 * words, dtype=np.uint8))
        for a, b in _slices(np.append(True, np.diff(code) != 0)[: len(code)], np.ones(len(code), np.int64), COMPARE):
            mine = again[a:b]
            of = np.searchsorted(before, mine, side="right") - 1
            at, owner = firsts[of] + mine - before[of], docs[of] >> shift
            keys = []
            for k in range(words):
                value = np.zeros(len(mine), dtype=np.uint64)
                for i in range(8):
                    byte = padded[at + 8 * k + i] if 8 * k + i < window else np.zeros(len(mine), np.uint8)
                    value = (value << _U(8)) | byte.astype(np.uint64)
                keys.append(value)
            array = np.lexsort(keys[::-1])
            differ = np.zeros(len(array) - 1, dtype=bool)
            for value in keys:
                differ |= np.diff(value[array]) != 0
            edge = np.append(True, differ)
            least = np.minimum.reduceat(owner[array], np.flatnonzero(edge))
            covered[mine[array]] = least[np.cumsum(edge) - 1] < owner[array]
        return covered

    def kept(self, tokens: bytes, covered: np.ndarray) -> bytes:
        return np.frombuffer(tokens, dtype=np.uint8)[~covered].tobytes() if covered.any() else tokens


def remove_repeated_bytes(docs: DataFrame, window: int = 50, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256: every byte covered by a window that also starts in a lesser document goes."""
    return covered_by_lesser(docs, BytePhrases(window), id_col, text_col).withColumnRenamed("n_tokens", "n_bytes")
