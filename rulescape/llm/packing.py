"""Best-fit packing of tokenised documents into sequences of fixed capacity, by bin completion.

There are at most ``capacity`` different piece lengths, so the packing problem of any corpus is a table of at most
``capacity`` counts.  That table is all the driver sees.  It is solved by branch-and-bound over bin completions: the
largest length left is put in a bin, its undominated fillings are enumerated, each is applied as often as the counts
allow, branches are cut by a bound on the waste, and best-fit decreasing gives the first incumbent.  The answer is a
list of filling patterns with multiplicities; pieces find their place by their rank among the pieces of their length,
which distributed prefix counts give.

Defined results: a null text is empty and gives the single end token; rows with a null id take no part; repeated rows
are packed as often as they come.  Other columns are ignored, whatever their names.
"""

from __future__ import annotations

import json
import zlib
from bisect import bisect_right
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import partitions_for, stash, text_runs, tidied

CAPACITY = 2048
#: Bounds of the search, all parameters of ``complete_bins``: undominated fillings tried around one largest piece, steps that
#: enumerate them, and branches in all.  Beyond them the best packing known stands; it is never worse than best fit.
FILLINGS, STEPS, BRANCHES = 12, 360, 256
#: Different words of a generation whose ids a worker remembers; two generations take some 130 MB at most.
REMEMBERED = 600_000
#: Texts that a worker takes up at once: rows, and bytes unless one text alone has more.  Split into words, a text takes some
#: ten times its bytes, so a whole Arrow batch (10,000 texts) would take more than all that is remembered.
RUN_ROWS, RUN_BYTES = 512, 1 << 20


# ---------------------------------------------------------------- solving a table of counts


@dataclass
class Packing:
    """``patterns``: (lengths of one bin, largest first, how many such bins)."""

    capacity: int
    patterns: list[tuple[tuple[int, ...], int]] = field(default_factory=list)

    @property
    def bins(self) -> int:
        return sum(times for _, times in self.patterns)


def lower_bound(counts: dict[int, int], capacity: int) -> int:
    """No packing has fewer bins: the best, over thresholds, of counting large pieces alone and pouring the rest."""
    table = np.zeros(capacity + 2, dtype=np.int64)
    table[list(counts)] = list(counts.values())
    number, words = np.cumsum(table), np.cumsum(table * np.arange(capacity + 2))  # of lengths up to x
    low = np.arange(capacity // 2 + 1)
    alone = number[capacity] - number[capacity - low]
    many = number[capacity - low] - number[capacity // 2]
    space = many * capacity - (words[capacity - low] - words[capacity // 2])
    small = words[capacity // 2] - np.where(low > 0, words[low - 1], 0)
    bound = alone + many + np.maximum(0, -(-(small - space) // capacity))
    return max(int(bound.max()), -(-int(words[capacity]) // capacity))


def best_fit(counts: dict[int, int], capacity: int) -> Packing:
    """Best-fit decreasing, many equal pieces at a time: bins with equal room are one entry."""
    rooms: dict[int, list[list]] = {}  # room -> entries [lengths, times]
    order: list[int] = []  # rooms that have bins, sorted
    for length in sorted(counts, reverse=True):
        left = counts[length]
        while left:
            at = _first_at_least(order, length)
            if at is None:
                each = capacity // length
                bins, rest = divmod(left, each)
                for lengths, times in (((length,) * each, bins), ((length,) * rest, 1 if rest else 0)):
                    if times:
                        _put(rooms, order, capacity - length * len(lengths), [lengths, times])
                left = 0
                continue
            room = order[at]
            entry = rooms[room].pop()
            if not rooms[room]:
                del rooms[room]
                order.pop(at)
            lengths, times = entry
            used = min(times, left)
            if used < times:
                _put(rooms, order, room, [lengths, times - used])
            _put(rooms, order, room - length, [(*lengths, length), used])
            left -= used
    merged: dict[tuple[int, ...], int] = {}
    for entries in rooms.values():
        for lengths, times in entries:
            merged[lengths] = merged.get(lengths, 0) + times
    return Packing(capacity, sorted(merged.items(), reverse=True))


def _first_at_least(order: list[int], length: int) -> int | None:
    at = bisect_right(order, length - 1)
    return at if at < len(order) else None


def _put(rooms: dict[int, list[list]], order: list[int], room: int, entry: list) -> None:
    if room not in rooms:
        rooms[room] = []
        order.insert(bisect_right(order, room), room)
    rooms[room].append(entry)


def _fits_into(small: tuple[int, ...], large: tuple[int, ...]) -> bool:
    """Whether the pieces of small can be dealt into bins as large as the pieces of large (first fit by size)."""
    room = sorted(large)
    for piece in sorted(small, reverse=True):
        at = next((i for i, r in enumerate(room) if r >= piece), None)
        if at is None:
            return False
        room[at] -= piece
        room.sort()
    return True


def fillings(counts: dict[int, int], largest: int, capacity: int, most: int = FILLINGS, steps: int = STEPS) -> list[tuple[int, ...]]:
    """Undominated ways to fill the bin of the largest piece, least waste first.

    A filling is dominated by one whose pieces could hold its own: whatever packing uses the first, one with the second
    is as good.  With one further piece only the largest that fits is undominated among single pieces; with more, sums
    must beat it.
    """
    room = capacity - largest
    sizes = [x for x in sorted(counts, reverse=True) if x <= room and counts[x] - (x == largest) > 0]
    if not sizes:
        return [()]
    found: list[tuple[int, ...]] = [(sizes[0],)]
    seen = {found[0]}
    budget = [steps]

    def grow(at: int, chosen: tuple[int, ...], left: int) -> None:
        for i in range(at, len(sizes)):
            if budget[0] <= 0:
                return
            x = sizes[i]
            if x > left or chosen.count(x) >= counts[x] - (x == largest):
                continue
            budget[0] -= 1
            more = (*chosen, x)
            if (len(more) > 1 and sum(more) > sizes[0]) and more not in seen:
                seen.add(more)
                found.append(more)
            if left > x and sizes[-1] <= left - x:
                grow(i, more, left - x)
            if left == x:
                return

    grow(0, (), room)
    found.sort(key=lambda f: (-sum(f), len(f), tuple(-x for x in f)))
    kept: list[tuple[int, ...]] = []
    for one in found:
        if not any(sum(other) >= sum(one) and _fits_into(one, other) for other in kept):
            kept.append(one)
        if len(kept) >= most:
            break
    return kept


def complete_bins(counts: dict[int, int], capacity: int = CAPACITY, branches: int = BRANCHES, most: int = FILLINGS, steps: int = STEPS) -> Packing:
    """Branch-and-bound over bin completions; never worse than best-fit decreasing."""
    counts = {x: n for x, n in counts.items() if n > 0}
    if any(not 0 < x <= capacity for x in counts):
        raise ValueError("lengths must be from 1 to the capacity")
    best = best_fit(counts, capacity)
    goal = lower_bound(counts, capacity)
    total = sum(x * n for x, n in counts.items())
    left = branches
    stack: list[tuple[dict[int, int], list[tuple[tuple[int, ...], int]], int, int]] = [(counts, [], 0, 0)]
    while stack and best.bins > goal and left > 0:
        state, chosen, used, waste = stack.pop()
        left -= 1
        if not state:
            if used < best.bins:
                best = Packing(capacity, chosen)
            continue
        # A better packing wastes less than one bin fewer than the incumbent does.
        if waste > (best.bins - 1) * capacity - total or used + lower_bound(state, capacity) >= best.bins:
            continue
        largest = max(state)
        branch = []
        for filling in fillings(state, largest, capacity, most, steps):
            pieces = (largest, *filling)
            times = min(state[x] // pieces.count(x) for x in set(pieces))
            rest = dict(state)
            for x in set(pieces):
                rest[x] -= times * pieces.count(x)
                if not rest[x]:
                    del rest[x]
            branch.append((rest, [*chosen, (pieces, times)], used + times, waste + times * (capacity - sum(pieces))))
        # The incumbent of every branch: what is left goes by best fit.
        rest, picked, bins, _ = branch[0]
        tail = best_fit(rest, capacity)
        if bins + tail.bins < best.bins:
            best = Packing(capacity, picked + tail.patterns)
        stack.extend(reversed(branch))
    return best


# ---------------------------------------------------------------- tokens


#: Fixed values of the tokenizer file that the fast way is made for: its normalisers, and its pattern of words.
NORMALIZERS = ["NFC", "Replace", "Lowercase"]
WORDS = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
#: The same words in texts of ASCII and Latin letters, lower-cased; letters first, as most words are.
_LATIN_WORDS = r"[a-zß-öø-ÿ]+|[0-9]|'s|'t|'re|'ve|'m|'ll|'d|[^\sa-zß-öø-ÿ0-9]+"


class _Ids:
    """Ids of texts, as little-endian 32-bit bytes.

    Where the tokenizer lower-cases, drops white space and splits words by the pattern above, texts of ASCII and Latin
    letters are split here, and each different word is encoded once, many in one go.  Words are remembered in two
    generations: when the young one is full, it becomes the old one, and what is met again moves up.  All other texts
    and tokenizers go through the library whole.
    """

    def __init__(self, path: str) -> None:
        import re

        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.ids: dict[str, bytes] = {}
        self.old: dict[str, bytes] = {}
        file = json.loads(self.tokenizer.to_str())
        kinds = [n.get("type") for n in (file.get("normalizer") or {}).get("normalizers", [])]
        split = ((file.get("pre_tokenizer") or {}).get("pretokenizers") or [{}])[0].get("pattern", {}).get("Regex")
        suffix = file["model"].get("end_of_word_suffix")
        self.fast = kinds == NORMALIZERS and split == WORDS and bool(suffix)
        self.specials = [a["content"] for a in file.get("added_tokens", [])]
        self.words = re.compile(_LATIN_WORDS).findall
        # Blanks that the two libraries class alike, the other ASCII, and the letters.
        plain = [*b"\t\n\x0b\x0c\r", *range(32, 127), *range(0xC0, 0xD7), *range(0xD8, 0xF7), *range(0xF8, 0x100)]
        self.plain = bytes(plain)
        self.ends = np.zeros(self.tokenizer.get_vocab_size(True), dtype=bool)
        self.ends[[i for word, i in self.tokenizer.get_vocab(False).items() if suffix and word.endswith(suffix)]] = True

    def _split(self, text: str) -> list[str] | None:
        if not self.fast:
            return None
        try:
            raw = text.encode("latin-1")
        except UnicodeEncodeError:
            return None
        if raw.translate(None, self.plain) or any(s in text for s in self.specials):
            return None
        return self.words(text.lower())

    def _learn(self, words: set[str]) -> None:
        if len(self.ids) > REMEMBERED:
            self.old, self.ids = self.ids, {}
        new = words.difference(self.ids)
        if self.old:
            known = new.intersection(self.old)
            self.ids.update(zip(known, map(self.old.__getitem__, known), strict=True))
            new -= known
        wanted = list(new)
        for at in range(0, len(wanted), 8192):
            some = wanted[at : at + 8192]
            ids = np.asarray(self.tokenizer.encode(" ".join(some), add_special_tokens=False).ids, dtype="<u4")
            cut = (4 * (np.flatnonzero(self.ends[ids]) + 1)).tolist()
            if len(cut) != len(some):
                raise ValueError("the tokenizer does not end every word once")
            raw = ids.tobytes()
            self.ids.update((w, raw[a:b]) for w, a, b in zip(some, [0, *cut], cut, strict=False))

    def of_all(self, texts: list[str | None]) -> list[bytes]:
        split = [self._split(t) if t else [] for t in texts]
        self._learn(set().union(*(s for s in split if s)))
        get = self.ids.__getitem__
        return [b"".join(map(get, s)) if s is not None else self.encoded(t) for s, t in zip(split, texts, strict=True)]

    def encoded(self, text: str) -> bytes:
        return np.asarray(self.tokenizer.encode(text, add_special_tokens=False).ids, dtype="<u4").tobytes()


def _worker_ids(path: str) -> _Ids:
    """One memory of words for each Python worker, over all tasks that it runs.

    This subpackage is pickled by value, so its own globals are new in every task; a module of the worker's process is not.
    """
    import sys
    from types import ModuleType

    memory = sys.modules.setdefault("rulescape_worker_memory", ModuleType("rulescape_worker_memory")).__dict__
    if path not in memory:
        memory[path] = _Ids(path)
    return memory[path]


PIECES = "doc_id long, piece int, start long, length int, ids_crc32 long"


def tokenised_pieces(docs: DataFrame, tokenizer_path: str, capacity: int, id_col: str, text_col: str, with_ids: bool = False) -> DataFrame:
    """Pieces of at most ``capacity`` tokens of every whole text and its end token 0."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids_of = _worker_ids(tokenizer_path)
        end = b"\0\0\0\0"

        def some(docs: list, texts: list) -> pa.RecordBatch:
            rows: list[tuple] = []
            for doc, ids in zip(docs, ids_of.of_all(texts), strict=True):
                ids += end
                for piece, at in enumerate(range(0, len(ids), 4 * capacity)):
                    part = ids[at : at + 4 * capacity]
                    rows.append((doc, piece, at // 4, len(part) // 4, zlib.crc32(part), part))
            columns = list(zip(*rows, strict=True)) if rows else [[]] * 6
            kinds = [pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.int64(), pa.binary()]
            names = ["doc_id", "piece", "start", "length", "ids_crc32", "ids"][: 5 + with_ids]
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)][: 5 + with_ids], names)

        for batch in batches:
            for at, n in text_runs(batch.column(1), RUN_ROWS, RUN_BYTES):
                yield some(*(batch.column(i).slice(at, n).to_pylist() for i in range(2)))

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).where("doc_id IS NOT NULL")
    return rows.mapInArrow(tidied(run), PIECES + (", ids binary" if with_ids else ""))


# ---------------------------------------------------------------- places


def _slots(packing: Packing) -> dict[str, np.ndarray]:
    """For the k-th piece of a length (from 0): its bin and place, as sorted runs keyed by length * 2^40 + first rank."""
    given: dict[int, int] = {}
    rows = []
    base = 0
    for lengths, times in packing.patterns:
        offset = 0
        for length in lengths:
            rank = given.get(length, 0)
            rows.append(((length << 40) + rank, base, offset))
            given[length] = rank + times
            offset += length
        base += times
    rows.sort()
    keys, bases, offsets = (np.array(c, dtype=np.int64) for c in zip(*rows, strict=True))
    return {"keys": keys, "bases": bases, "offsets": offsets}


def pack_documents(
    docs: DataFrame, tokenizer_path: str, capacity: int = CAPACITY, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False
) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, (ids,) sequence_id, offset: every piece and its place.

    What reaches the driver is a count for each length, at most ``capacity`` rows.
    """
    pieces = stash(tokenised_pieces(docs, tokenizer_path, capacity, id_col, text_col, with_ids), "pack-pieces", compact=not with_ids)
    counts = {r["length"]: r["n"] for r in pieces.groupBy("length").agg(F.count("*").alias("n")).collect()}
    packing = complete_bins(counts, capacity)
    if not counts:
        return pieces.select("*", F.lit(0).cast("long").alias("sequence_id"), F.lit(0).cast("long").alias("offset"))
    # Rank of a piece among those of its length: buckets by a hash of the piece, counts before a bucket, rank inside it.
    buckets = max(4 * partitions_for(pieces), -(-sum(counts.values()) // 4096))
    dealt = pieces.withColumn("bucket", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(buckets)))
    per = dealt.groupBy("length", "bucket").agg(F.count("*").alias("n"))
    before = Window.partitionBy("length").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    before = per.select("length", "bucket", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("before"))
    inside = Window.partitionBy("length", "bucket").orderBy("doc_id", "piece")
    ranked = dealt.withColumn("inside", F.row_number().over(inside) - 1).join(before, ["length", "bucket"])
    ranked = ranked.withColumn("rank", F.col("before") + F.col("inside")).drop("bucket", "before", "inside")
    slots = _slots(packing)  # bounded by the number of lengths, not by the corpus

    @F.pandas_udf("struct<sequence_id:long,offset:long>")
    def place(length, rank):
        import pandas as pd

        key = (length.to_numpy().astype(np.int64) << 40) + rank.to_numpy()
        at = np.searchsorted(slots["keys"], key, side="right") - 1
        return pd.DataFrame({"sequence_id": slots["bases"][at] + key - slots["keys"][at], "offset": slots["offsets"][at]})

    placed = ranked.withColumn("at", place("length", "rank"))
    ids = ["ids"] if with_ids else []
    return placed.select(
        "doc_id", "piece", "start", F.col("length").cast("long").alias("length"), "ids_crc32", *ids, F.col("at.sequence_id"), F.col("at.offset")
    )


def packed_sequences(packed: DataFrame) -> DataFrame:
    """sequence_id, ids (binary, little-endian 32-bit), documents: the filled sequences of pieces packed ``with_ids``."""
    parts = packed.groupBy("sequence_id").agg(F.array_sort(F.collect_list(F.struct("offset", "ids", "doc_id"))).alias("p"))
    joined = F.aggregate("p", F.lit(b"").cast("binary"), lambda acc, x: F.concat(acc, x["ids"]))
    return parts.select("sequence_id", joined.alias("ids"), F.col("p.doc_id").alias("documents"))
