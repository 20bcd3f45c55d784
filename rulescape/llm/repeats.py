"""Repeats across documents: which tokens are covered by a window of L tokens that also starts in a lesser document.

A window is a run of L consecutive tokens of one document.  A parser (bytes or words, see the two modules on top of this
one) gives every window an *anchor* inside it that depends on the window's content alone, so equal windows have equal
anchors.  Consecutive windows with one anchor make a *phrase*: the tokens from the first window's start to the last
one's end.  From there:

1. Phrases are folded where they are read: of equal ones of a batch only the least document's travels, the others are
   covered whole.  Equal means equal in length and in two independent 64-bit hashes of the content, 128 bits together.
   Each window holds half of what it holds besides the anchor to the left of it, or else to the right, so a phrase is a
   *left half* (its first windows) and a *right half* (the others), each with the hash of the anchor and that context.
   Halves are dealt by this hash, never by the anchor alone: a frequent anchor has very many different contexts.
2. Equal phrases meet with their left halves (by content, without one) and are covered whole but for the least
   document's.  Different phrases that share a window agree in the half that has it.  Only such halves are *open*.
3. Texts meet their covered ranges, by document.  Documents without open halves are done; of the others, the open
   halves' contents travel once more and are compared in full.
4. The remaining documents meet what that gave.

Everything that travels is packed in blobs per bucket, one bucket for each task, with bounded batches on either side; a
passage in very many documents leaves a batch once, whatever the number of its copies.  Tasks unpack and compare in
passes over a part of the contexts, so beside the blobs a task holds no more than a pass needs.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import as_bytes, partitions_for, release_shuffles, stash

#: Bytes of text parsed together; bytes of one vectorised chunk.
BATCH_BYTES, CHUNK = 6 << 20, 1 << 18
#: Phrases that meet, and windows that are compared, in one pass of a task (more only if they have one context).
MEET, COMPARE = 1 << 19, 1 << 19
#: Bytes of input files for each shuffle partition.
EACH = 10 << 20

_U = np.uint64
MIX1, MIX2 = _U(0x9E3779B97F4A7C15), _U(0xD6E8FEB86659FD93)


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> _U(32))) * MIX2
    x = (x ^ (x >> _U(29))) * MIX1
    return x ^ (x >> _U(32))


class RangeHash:
    """Hashes of token ranges by prefix sums of a polynomial, modulo 2^64."""

    def __init__(self, base: int) -> None:
        self.base, self.inverse = base | 5, pow(base | 5, -1, 1 << 64)
        self.powers = self.back = np.ones(1, dtype=np.uint64)

    def _reach(self, n: int) -> None:
        if len(self.powers) >= n:
            return
        n = max(n, 2 * len(self.powers))
        for name, factor in (("powers", self.base), ("back", self.inverse)):
            steps = np.full(n, factor, dtype=np.uint64)
            steps[0] = 1
            setattr(self, name, np.multiply.accumulate(steps))

    def sums(self, values: np.ndarray) -> np.ndarray:
        self._reach(len(values) + 1)
        out = np.zeros(len(values) + 1, dtype=np.uint64)
        np.cumsum(values * self.powers[: len(values)], out=out[1:])
        return out

    def of(self, sums: np.ndarray, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
        return mix((sums[stop] - sums[start]) * self.back[start] + (stop - start).astype(np.uint64) * MIX1)


#: A phrase: document, first window's start, windows, windows of the left half, hashes of the anchor with each half context
#: (0 without such a half) and, two independent ones that together name its content, the whole.
PHRASE = ["doc", "start", "n", "near", "left", "right", "whole", "check"]


class Parser:
    """What the two kinds of tokens differ in."""

    window: int

    def tokens(self, text: bytes):
        """The text's tokens, as something with a length and slices."""
        raise NotImplementedError

    def phrases(self, pieces: list) -> dict[str, np.ndarray]:
        """Phrases of several pieces at once: arrays piece, start (in the piece), n, near and the hashes."""
        raise NotImplementedError

    def content(self, tokens, start: int, stop: int) -> bytes:
        raise NotImplementedError

    def in_lesser(self, docs: np.ndarray, counts: np.ndarray, contents: list[bytes], shift: int) -> np.ndarray:
        """For each window of each content (counts of them, in order): whether a lesser doc's content has it too."""
        raise NotImplementedError

    def kept(self, tokens, covered: np.ndarray) -> bytes:
        raise NotImplementedError

    # ---- shared by both

    def parsed(self, docs: list[int], texts: list[bytes]) -> dict[str, np.ndarray]:
        """Phrases of documents, in chunks; a very long document goes in pieces that overlap by a window less one."""
        found: list[dict[str, np.ndarray]] = []
        pieces, owners, offsets, held = [], [], [], 0

        def flush() -> None:
            nonlocal pieces, owners, offsets, held
            if pieces:
                got = self.phrases(pieces)
                piece = got.pop("piece")
                got["doc"] = np.array(owners, dtype=np.int64)[piece]
                got["start"] = got["start"] + np.array(offsets, dtype=np.int64)[piece]
                found.append(got)
            pieces, owners, offsets, held = [], [], [], 0

        for doc, text in zip(docs, texts, strict=True):
            tokens = self.tokens(text)
            at = 0
            while len(tokens) - at >= self.window:
                piece = tokens[at : at + 8 * CHUNK]
                pieces.append(piece)
                owners.append(doc)
                offsets.append(at)
                held += len(piece)
                if held >= CHUNK:
                    flush()
                at += len(piece) - self.window + 1
        flush()
        if not found:
            return {name: np.zeros(0, dtype=np.int64 if name in ("doc", "start", "n", "near") else np.uint64) for name in PHRASE}
        return {name: np.concatenate([f[name] for f in found]) for name in PHRASE}


# ---------------------------------------------------------------- blobs


def _pack(columns: list[np.ndarray]) -> bytes:
    """Columns one after the other, each in the fewest bytes its values need; documents, the first, as steps from the least.

    Columns that hold numbers are sorted by document, so the steps are small and their bytes repeat.
    """
    doc = columns[0]
    first = int(doc[0]) if len(doc) else 0
    steps = np.diff(doc, prepend=first)
    out = [len(doc).to_bytes(4, "little"), first.to_bytes(8, "little", signed=True)]
    for column in (steps, *columns[1:]):
        top = int(column.max(initial=0))
        width = 8 if column.dtype.itemsize == 8 and (top >= 1 << 32 or int(column.min(initial=0)) < 0) else 4 if top >= 1 << 16 else 2 if top >= 1 << 8 else 1
        out += [bytes([width]), column.astype(f"<u{width}").tobytes()]
    return b"".join(out)


def _unpack(blob: bytes, kinds: list[str]) -> list[np.ndarray]:
    n, first = int.from_bytes(blob[:4], "little"), int.from_bytes(blob[4:12], "little", signed=True)
    out, at = [], 12
    for kind in kinds:
        width = blob[at]
        column = np.frombuffer(blob, dtype=f"<u{width}", count=n, offset=at + 1).astype(kind)
        at += 1 + n * width
        out.append(column)
    out[0] = first + np.cumsum(out[0])
    return out


_LEFTS = ["<i8", "<u4", "<u1", "<u1", "<u4", "<u8", "<u8"]  # doc, start, n, near, left, whole, check
_RIGHTS = ["<i8", "<u4", "<u1", "<u4", "<u8"]  # doc, start, n (both of the half), right, whole
_COVERS = ["<i8", "<u4", "<u4"]  # doc, start, stop
_OPENS = ["<i8", "<u4", "<u1", "<u4"]  # doc, start, n, home
_CONTENTS = ["<i8", "<u4", "<u1", "<u4", "<u4"]  # doc, start, n, home, length


def _home(half: np.ndarray, whole: np.ndarray) -> np.ndarray:
    """Where halves meet, 31 bits: their context's hash (which is odd); phrases without such a half meet by content."""
    return np.where(half != 0, half.astype(np.uint32) >> np.uint32(1), (whole & _U(0x7FFFFFFF)).astype(np.uint32))


class Owners:
    """Which task owns a document; the same in numpy and SQL, and even whatever step the ids have."""

    def __init__(self, parts: int) -> None:
        self.parts, self.prime = parts, _prime(16 * parts)

    def __call__(self, doc: np.ndarray) -> np.ndarray:
        return doc % self.prime % self.parts

    def column(self, name: str) -> Column:
        return F.pmod(F.pmod(name, F.lit(self.prime)), F.lit(self.parts)).cast("int")


def _by_bucket(bucket: np.ndarray, columns: list[np.ndarray]) -> Iterator[tuple[int, bytes]]:
    order = np.lexsort((columns[1], columns[0], bucket))
    bucket = bucket[order]
    columns = [c[order] for c in columns]
    edges = np.flatnonzero(np.append(np.diff(bucket, prepend=-1) != 0, True))
    for a, b in zip(edges[:-1], edges[1:], strict=True):
        yield int(bucket[a]), _pack([c[a:b] for c in columns])


def _split_long(got: dict[str, np.ndarray]) -> dict[str, np.ndarray]:
    assert int(got["n"].max(initial=0)) < 256
    return got


def _rows(rows: list[tuple[int, int, bytes]]) -> pa.RecordBatch:
    kinds = (pa.int32(), pa.int32(), pa.binary())
    columns = list(zip(*rows, strict=True)) if rows else [[]] * 3
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], ["kind", "bucket", "blob"])


# ---------------------------------------------------------------- the four steps


def _step1(parser: Parser, buckets: int, owners: Owners, shift: int):
    """Documents to phrases (kind 1, by left half; kind 2, those with a right half, by that) and to ranges that the batch
    itself shows covered (kind 0, by owner)."""

    def emit(docs: list[int], texts: list[bytes]) -> pa.RecordBatch:
        got = _split_long(parser.parsed(docs, texts))
        if not len(got["doc"]):
            return _rows([])
        order = np.lexsort((got["doc"], got["n"], got["check"], got["whole"]))
        got = {name: column[order] for name, column in got.items()}
        fresh = np.append(True, (np.diff(got["whole"]) != 0) | (np.diff(got["check"]) != 0) | (np.diff(got["n"]) != 0))
        least = got["doc"][np.flatnonzero(fresh)][np.cumsum(fresh) - 1]
        again = got["doc"] >> shift != least >> shift
        stop = got["start"] + got["n"] - 1 + parser.window
        rows = [(0, b, x) for b, x in _by_bucket(owners(got["doc"][again]), [got["doc"][again], got["start"][again].astype("<u4"), stop[again].astype("<u4")])]
        doc, start, n, near, left, right, whole, check = (got[name][~again] for name in PHRASE)
        columns = [doc, start.astype("<u4"), n.astype("<u1"), near.astype("<u1"), left.astype("<u4"), whole.astype("<u8"), check.astype("<u8")]
        rows += [(1, b, x) for b, x in _by_bucket(_home(left, whole).astype(np.int64) % buckets, columns)]
        two = np.flatnonzero(right)
        columns = [doc[two], (start + near)[two].astype("<u4"), (n - near)[two].astype("<u1"), right[two].astype("<u4"), whole[two].astype("<u8")]
        rows += [(2, b, x) for b, x in _by_bucket(_home(right[two], whole[two]).astype(np.int64) % buckets, columns)]
        return _rows(rows)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        docs, texts, size = [], [], 0
        for batch in batches:
            for doc, text in zip(batch.column(0).to_pylist(), as_bytes(batch.column(1)), strict=True):
                docs.append(doc)
                texts.append(text or b"")
                size += len(texts[-1])
                if size >= BATCH_BYTES:
                    yield emit(docs, texts)
                    docs, texts, size = [], [], 0
        if docs:
            yield emit(docs, texts)

    return run


def _joint(parts: list[list[np.ndarray]], kinds: list[str]) -> list[np.ndarray]:
    return [np.concatenate(c) for c in zip(*parts, strict=True)] if parts else [np.zeros(0, dtype=k) for k in kinds]


def _passes(blobs: list[bytes], kinds: list[str], half: int, whole: int, buckets: int) -> Iterator[list[np.ndarray]]:
    """What the blobs hold, a part of the homes at a time."""
    passes = 1 + sum(int.from_bytes(b[:4], "little") for b in blobs) // MEET
    for number in range(passes):
        parts = []
        for blob in blobs:
            columns = _unpack(blob, kinds)
            if passes > 1:
                mine = _home(columns[half], columns[whole]) // np.uint32(buckets) % np.uint32(passes) == number
                columns = [c[mine] for c in columns]
            parts.append(columns)
        yield _joint(parts, kinds)


def _leads(doc: np.ndarray, fresh: np.ndarray, shift: int) -> np.ndarray:
    """Of phrases in order of content and document, with the first of each content: those of the content's least document."""
    return doc >> shift == (doc[np.flatnonzero(fresh)] >> shift)[np.cumsum(fresh) - 1]


def _mixed(doc: np.ndarray, half: np.ndarray, shift: int) -> np.ndarray:
    """Places of the halves whose context is in another document, too."""
    real = np.flatnonzero(half)
    order = real[np.argsort(half[real], kind="stable")]
    edge = np.append(True, np.diff(half[order]) != 0)[: len(order)]
    first = np.flatnonzero(edge)
    if not len(first):
        return first
    low, high = np.minimum.reduceat(doc[order], first), np.maximum.reduceat(doc[order], first)
    return order[(low >> shift != high >> shift)[np.cumsum(edge) - 1]]


def _step2(parser: Parser, buckets: int, owners: Owners, shift: int):
    """Halves that meet by context: phrases covered whole (kind 0), or open halves (kind 1); both by owner."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lefts, rights = [], []
        for batch in batches:
            passed = []
            for kind, bucket, blob in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
                if kind == 0:
                    passed.append((0, bucket, blob))
                else:
                    (lefts if kind == 1 else rights).append(blob)
            if passed:
                yield _rows(passed)
        covers, opens = [], []
        for columns in _passes(lefts, _LEFTS, 4, 5, buckets):
            doc, start, n, near, left, whole, check = columns
            if not len(doc):
                continue
            order = np.lexsort((doc, n, check, whole))
            doc, start, n, near, left, whole, check = (c[order] for c in columns)
            fresh = np.append(True, (np.diff(whole) != 0) | (np.diff(check) != 0) | (np.diff(n) != 0))
            lead = _leads(doc, fresh, shift)
            covers.append([doc[~lead], start[~lead], (start[~lead].astype(np.int64) + n[~lead] - 1 + parser.window).astype("<u4")])
            lead = np.flatnonzero(lead)
            lead = lead[_mixed(doc[lead], left[lead], shift)]
            opens.append([doc[lead], start[lead], near[lead], _home(left[lead], whole[lead])])
        lefts.clear()
        for columns in _passes(rights, _RIGHTS, 3, 4, buckets):
            doc, start, n, right, whole = columns
            if not len(doc):
                continue
            order = np.lexsort((doc, whole))
            doc, start, n, right, whole = (c[order] for c in columns)
            lead = np.flatnonzero(_leads(doc, np.append(True, np.diff(whole) != 0), shift))
            lead = lead[_mixed(doc[lead], right[lead], shift)]
            opens.append([doc[lead], start[lead], n[lead], _home(right[lead], whole[lead])])
        rows = []
        for kind, parts, kinds in ((0, covers, _COVERS), (1, opens, _OPENS)):
            found = _joint(parts, kinds)
            rows += [(kind, b, x) for b, x in _by_bucket(owners(found[0]), found)]
        yield _rows(rows)

    return run


DONE = "kind int, doc_id long, n_tokens long, n_removed long, n_spans long, kept_sha256 string, bucket int, text string, blob binary"
_DONE = pa.schema(
    [("kind", pa.int32()), ("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("n_removed", pa.int64()), ("n_spans", pa.int64()),
     ("kept_sha256", pa.string()), ("bucket", pa.int32()), ("text", pa.string()), ("blob", pa.binary())]
)


class _Owned:
    """What one owner bucket has gathered for its documents, by document."""

    def __init__(self, blobs: list[bytes], kinds: list[str]) -> None:
        columns = _joint([_unpack(b, kinds) for b in blobs], kinds)
        order = np.argsort(columns[0], kind="stable")
        self.doc, *self.rest = (c[order] for c in columns)

    def of(self, doc: int) -> list[np.ndarray]:
        a, b = np.searchsorted(self.doc, [doc, doc + 1])
        return [c[a:b] for c in self.rest]


def _step3(parser: Parser, phrase_buckets: int):
    """Owner buckets in order, each with its ranges (kind 0) and open halves (kind 1) before its documents (kind 2).

    Gives finished documents (0), documents to be finished with the ranges known (1), and contents of open halves (2).
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, covers, opens, ready = None, [], [], None
        out: list[tuple] = []
        contents: dict[int, list[tuple[int, int, int, int, bytes]]] = {}
        size = 0

        def batch_of(rows: list[tuple]) -> pa.RecordBatch:
            columns = list(zip(*rows, strict=True)) if rows else [[]] * 9
            return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(columns, _DONE, strict=True)], schema=_DONE)

        def drained() -> list[tuple]:
            rows = [(2, None, None, None, None, None, b, None, _pack_contents(c)) for b, c in contents.items()]
            contents.clear()
            return rows

        for batch in batches:
            for bucket, kind, doc, text, blob in zip(*(batch.column(i).to_pylist() for i in range(3)), as_bytes(batch.column(3)), batch.column(4).to_pylist(), strict=True):
                if bucket != at:
                    at, covers, opens, ready = bucket, [], [], None
                if kind < 2:
                    (covers if kind == 0 else opens).append(blob)
                    continue
                if ready is None:
                    ready = _Owned(covers, _COVERS), _Owned(opens, _OPENS)
                    covers, opens = [], []
                text = text or b""
                start, stop = ready[0].of(doc)
                if blob is not None:
                    _, *more = _unpack(blob, _COVERS)
                    start, stop = np.concatenate([start, more[0]]), np.concatenate([stop, more[1]])
                begin, n, home = ready[1].of(doc)
                if len(begin):
                    tokens = parser.tokens(text)
                    for s, count, h in zip(begin.tolist(), n.tolist(), home.tolist(), strict=True):
                        content = parser.content(tokens, s, s + count - 1 + parser.window)
                        contents.setdefault(h % phrase_buckets, []).append((doc, s, count, h, content))
                        size += len(content)
                    out.append((1, doc, None, None, None, None, at, text.decode("utf-8", "replace"), _pack([np.full(len(start), doc, "<i8"), start.astype("<u4"), stop.astype("<u4")])))
                else:
                    out.append((0, doc, *_outcome(parser, text, start, stop), None, None, None))
                size += len(text) if len(begin) else 100
                if size > 8 << 20:
                    yield batch_of(out + drained())
                    out, size = [], 0
        yield batch_of(out + drained())

    return run


def _pack_contents(rows: list[tuple[int, int, int, int, bytes]]) -> bytes:
    doc, start, n, home, content = zip(*rows, strict=True)
    lengths = np.array([len(c) for c in content], dtype="<u4")
    return _pack([np.array(doc, "<i8"), np.array(start, "<u4"), np.array(n, "<u1"), np.array(home, "<u4"), lengths]) + b"".join(content)


def _outcome(parser: Parser, text: bytes, start: np.ndarray, stop: np.ndarray) -> tuple[int, int, int, str]:
    tokens = parser.tokens(text)
    count = len(tokens)
    if not len(start):
        return count, 0, 0, hashlib.sha256(parser.kept(tokens, np.zeros(count, bool))).hexdigest()
    change = np.zeros(count + 1, dtype=np.int32)
    np.add.at(change, start.astype(np.int64), 1)
    np.add.at(change, stop.astype(np.int64), -1)
    covered = np.cumsum(change[:-1]) > 0
    spans = int((np.diff(covered.astype(np.int8), prepend=0) == 1).sum())
    return count, int(covered.sum()), spans, hashlib.sha256(parser.kept(tokens, covered)).hexdigest()


def _step4(parser: Parser, owners: Owners, shift: int):
    """Contents of open halves, compared in full: ranges covered by windows of lesser documents (kind 0, by owner)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts, bodies = [], []
        for batch in batches:
            for blob in batch.column(1).to_pylist():
                parts.append(_unpack(blob, _CONTENTS))
                bodies.append(blob[len(blob) - int(parts[-1][4].sum()) :])
        if not parts:
            return
        doc, start, count, home, length = (c.astype(np.int64) for c in _joint(parts, _CONTENTS))
        raw = b"".join(bodies)
        del parts, bodies
        order = np.argsort(home, kind="stable")
        doc, start, count, at, length, home = (c[order] for c in (doc, start, count, np.cumsum(length) - length, length, home))
        found = []
        for a, b in _slices(np.append(True, np.diff(home) != 0), count, COMPARE):
            contents = [raw[i:j] for i, j in zip(at[a:b].tolist(), (at[a:b] + length[a:b]).tolist(), strict=True)]
            hit = np.flatnonzero(parser.in_lesser(doc[a:b], count[a:b], contents, shift))
            if not len(hit):
                continue
            before = np.cumsum(count[a:b]) - count[a:b]
            of = np.searchsorted(before, hit, side="right") - 1
            place = start[a:b][of] + hit - before[of]
            # Neighbouring windows of one half make one range.
            apart = (np.diff(hit) != 1) | (np.diff(of) != 0)
            first, last = np.append(True, apart), np.append(apart, True)
            found.append([doc[a:b][of[first]], place[first].astype("<u4"), (place[last] + parser.window).astype("<u4")])
        if found:
            columns = _joint(found, _COVERS)
            yield _rows([(0, x, y) for x, y in _by_bucket(owners(columns[0]), columns)])

    return run


def _slices(fresh: np.ndarray, sizes: np.ndarray, limit: int) -> Iterator[tuple[int, int]]:
    """Ranges of whole groups (fresh marks the first of each) that hold up to the limit in all, or one group."""
    first = np.flatnonzero(fresh)
    ends = np.append(first[1:], len(fresh))[: len(first)]
    total = np.cumsum(sizes)[ends - 1]
    a = done = 0
    while a < len(first):
        b = max(int(np.searchsorted(total, done + limit, side="right")), a + 1)
        yield int(first[a]), int(ends[b - 1])
        a, done = b, int(total[b - 1])


def _prime(least: int) -> int:
    while any(least % p == 0 for p in range(2, int(least**0.5) + 1)):
        least += 1
    return least


BLOBS = "kind int, bucket int, blob binary"


def _numbered(rows: DataFrame) -> tuple[DataFrame, int]:
    """Rows whose doc_id names one text, and by how many bits it then stands above the plain id.

    Where ids repeat, a few bits of the text's hash are put behind the id; the hash is salted until different texts of
    one id differ in them.
    """
    if rows.groupBy("doc_id").agg(F.count("*").alias("n")).where("n > 1").isEmpty():
        return rows, 0
    top = rows.agg(F.max(F.abs("doc_id"))).first()[0]
    shift = min(24, 62 - int(top).bit_length())
    if shift < 8:
        raise ValueError("repeated ids must be below 2^54")
    for salt in range(64):
        number = F.col("doc_id") * F.lit(1 << shift) + F.pmod(F.xxhash64(F.lit(salt), F.coalesce("text", F.lit(""))), F.lit(1 << shift))
        named = rows.withColumn("number", number)
        clash = named.groupBy("number").agg(F.count_distinct(F.xxhash64(F.coalesce("text", F.lit("")))).alias("n")).where("n > 1")
        if clash.isEmpty():
            return named.select(F.col("number").alias("doc_id"), "text"), shift
    raise ValueError("too many texts with one id")


def covered_by_lesser(docs: DataFrame, parser: Parser, id_col: str, text_col: str) -> DataFrame:
    """doc_id, n_tokens, n_removed, n_spans, kept_sha256 of every row with an id."""
    spark = docs.sparkSession
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).where("doc_id IS NOT NULL")
    parts = partitions_for(rows, EACH)
    rows, shift = _numbered(rows)
    owners = Owners(parts)
    met = rows.mapInArrow(_step1(parser, parts, owners, shift), BLOBS).repartitionById(parts, "bucket").mapInArrow(_step2(parser, parts, owners, shift), BLOBS)
    met = stash(met, "repeat-met", compact=True)
    release_shuffles(spark)

    def joined(found: DataFrame, texts: DataFrame) -> DataFrame:
        empty = [F.lit(None).cast("long").alias("doc_id"), F.lit(None).cast("string").alias("text")]
        both = found.select("bucket", "kind", *empty, "blob").unionByName(texts.select("bucket", F.lit(2).alias("kind"), "doc_id", "text", "blob"))
        return both.repartitionById(parts, "bucket").sortWithinPartitions("bucket", "kind")

    texts = rows.select(owners.column("doc_id").alias("bucket"), "doc_id", "text", F.lit(None).cast("binary").alias("blob"))
    step = stash(joined(met, texts).mapInArrow(_step3(parser, parts), DONE), "repeat-step")
    release_shuffles(spark)
    contents = step.where("kind = 2").select("bucket", "blob").repartitionById(parts, "bucket")
    found = contents.mapInArrow(_step4(parser, owners, shift), BLOBS)
    rest = joined(found, step.where("kind = 1").select("bucket", "doc_id", "text", "blob")).mapInArrow(_step3(parser, parts), DONE)
    wanted = ["doc_id", "n_tokens", "n_removed", "n_spans", "kept_sha256"]
    done = step.where("kind = 0").select(*wanted).unionByName(rest.where("kind = 0").select(*wanted))
    return done.withColumn("doc_id", F.shiftright("doc_id", shift)) if shift else done
