"""Exact deduplication in the manner of a Grace hash join.

Texts are equal when identical after lower-casing A-Z only.  Every map task first folds its own copies in a bounded
open-addressing table (so a text with millions of copies leaves each task once), the remaining texts are dealt by
content hash, and each dealt partition is split recursively into spill files until a bucket fits an open-addressing
table that compares complete contents.

Defined results: a null text counts as empty; rows with a null id take no part; of rows that repeat both id and text,
all are reported and counted in ``group_size`` and one is ``kept``.  Other columns are ignored, whatever their names.
"""

from __future__ import annotations

import hashlib
import os
import struct
import tempfile
from collections.abc import Iterator

import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import as_bytes, fresh_names, partitions_for, release_shuffles, stash

#: Bytes of texts that one table may hold before its bucket is split (or, in a map task, before the table is emptied).
TABLE_BYTES = 48 << 20
#: Spill files per split, and how often a bucket is split; a bucket of one hash cannot be split further.
FANOUT, DEPTH = 16, 6

_RECORD = "<qqqqi"


class ContentTable:
    """Open addressing with linear probing; a slot holds an entry number, entries are compared by hash, then by content."""

    def __init__(self) -> None:
        self.slots = [-1] * 1024
        self.hashes: list[int] = []
        self.contents: list[bytes] = []
        self.bytes = 0

    def find_or_add(self, key: int, content: bytes) -> int:
        mask = len(self.slots) - 1
        at = key & mask
        while (entry := self.slots[at]) >= 0:
            if self.hashes[entry] == key and self.contents[entry] == content:
                return entry
            at = (at + 1) & mask
        entry = self.slots[at] = len(self.hashes)
        self.hashes.append(key)
        self.contents.append(content)
        self.bytes += len(content)
        if 2 * len(self.hashes) > len(self.slots):
            self._grow()
        return entry

    def _grow(self) -> None:
        mask = 4 * len(self.slots) - 1
        self.slots = [-1] * (mask + 1)
        for entry, key in enumerate(self.hashes):
            at = key & mask
            while self.slots[at] >= 0:
                at = (at + 1) & mask
            self.slots[at] = entry


FOLDED = "rep long, doc_id long, lead boolean, sha string, h long, raw long, n long, content binary"


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def _fold(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows of one map task, each with the number of its local group; the group's leading row carries count and content."""
    base = TaskContext.get().partitionId() << 36
    given = 0
    table, shas, rows = ContentTable(), [], []

    def emit() -> pa.RecordBatch:
        best: dict[int, int] = {}
        count: dict[int, int] = {}
        for at, (entry, doc, _) in enumerate(rows):
            count[entry] = count.get(entry, 0) + 1
            if entry not in best or doc > rows[best[entry]][1]:
                best[entry] = at
        lead = [best[entry] == at for at, (entry, _, _) in enumerate(rows)]
        return pa.RecordBatch.from_arrays(
            [
                pa.array([base + given + entry for entry, _, _ in rows], pa.int64()),
                pa.array([row[1] for row in rows], pa.int64()),
                pa.array(lead, pa.bool_()),
                pa.array([shas[entry] for entry, _, _ in rows], pa.string()),
                pa.array([table.hashes[entry] for entry, _, _ in rows], pa.int64()),
                pa.array([row[2] for row in rows], pa.int64()),
                pa.array([count[entry] if first else None for (entry, _, _), first in zip(rows, lead, strict=True)], pa.int64()),
                pa.array([table.contents[entry] if first else None for (entry, _, _), first in zip(rows, lead, strict=True)], pa.binary()),
            ],
            ["rep", "doc_id", "lead", "sha", "h", "raw", "n", "content"],
        )

    for batch in batches:
        for doc, raw in zip(batch.column(0).to_pylist(), as_bytes(batch.column(1)), strict=True):
            content = (raw or b"").lower()  # bytes.lower() changes A-Z only
            digest = hashlib.sha256(content)
            before = len(table.hashes)
            entry = table.find_or_add(int.from_bytes(digest.digest()[:8], "little", signed=True), content)
            if entry == before:
                shas.append(digest.hexdigest())
            rows.append((entry, doc, _signed(xxhash.xxh64_intdigest(raw, 42)) if raw is not None else 42))
            if table.bytes > TABLE_BYTES // 2 or len(rows) >= 100_000:
                yield emit()
                given += len(table.hashes)
                table, shas, rows = ContentTable(), [], []
    if rows:
        yield emit()


def _spill_root() -> str | None:
    """One of Spark's own local folders on this machine, as Spark names them to its Python workers."""
    roots = [d for d in os.environ.get("SPARK_LOCAL_DIRS", "").split(",") if d and os.access(d, os.W_OK)]
    return roots[os.getpid() % len(roots)] if roots else None


RESOLVED = "rep long, keep_id long, group_size long, keeper boolean"


def _grace(batches: Iterator[pa.RecordBatch], table_bytes: int = TABLE_BYTES) -> Iterator[pa.RecordBatch]:
    def arriving() -> Iterator[tuple]:
        for batch in batches:
            yield from zip(*(batch.column(i).to_pylist() for i in range(5)), strict=True)

    def saved(file) -> Iterator[tuple]:
        file.seek(0)
        while head := file.read(struct.calcsize(_RECORD)):
            rep, doc, n, key, length = struct.unpack(_RECORD, head)
            yield rep, doc, n, key, file.read(length)

    def solve(records: Iterator[tuple], depth: int) -> Iterator[tuple]:
        """Groups of the records' texts; past the table's size, the rest goes to spill files and each is solved alone."""
        held, size = [], 0
        for record in records:
            held.append(record)
            size += len(record[4]) + 100
            if size > table_bytes and depth < DEPTH:
                break
        else:
            yield from grouped(held)
            return
        with tempfile.TemporaryDirectory(prefix="grace-", dir=_spill_root()) as folder:
            files = [open(os.path.join(folder, str(i)), "w+b", buffering=1 << 16) for i in range(FANOUT)]  # noqa: SIM115
            try:
                for source in (held, records):
                    for rep, doc, n, key, content in source:
                        file = files[(key >> (4 * depth + 12)) % FANOUT]
                        file.write(struct.pack(_RECORD, rep, doc, n, key, len(content)))
                        file.write(content)
                    if source is held:
                        held = []
                for file in files:
                    yield from solve(saved(file), depth + 1)
            finally:
                for file in files:
                    file.close()

    def grouped(records: list[tuple]) -> Iterator[tuple]:
        table = ContentTable()
        members: list[list[tuple[int, int, int]]] = []
        for rep, doc, n, key, content in records:
            entry = table.find_or_add(key, content)
            if entry == len(members):
                members.append([])
            members[entry].append((doc, rep, n))
        for group in members:
            keep, keeper, _ = max(group)
            size = sum(n for _, _, n in group)
            for _, rep, _ in group:
                yield rep, keep, size, rep == keeper

    out: list[tuple] = []
    for row in solve(arriving(), 0):
        out.append(row)
        if len(out) >= 50_000:
            yield _resolved(out)
            out = []
    if out:
        yield _resolved(out)


def _resolved(rows: list[tuple]) -> pa.RecordBatch:
    kinds = (pa.int64(), pa.int64(), pa.int64(), pa.bool_())
    return pa.RecordBatch.from_arrays(
        [pa.array(column, kind) for column, kind in zip(zip(*rows, strict=True), kinds, strict=True)],
        ["rep", "keep_id", "group_size", "keeper"],
    )


def exact_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: doc_id, keep_id, group_size, kept, text_sha256 (of the lower-cased text), and raw_hash,
    which is Spark's ``xxhash64`` of the text as it is."""
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).where("doc_id IS NOT NULL")
    parts = partitions_for(rows)
    folded = stash(rows.mapInArrow(_fold, FOLDED), "exact-folded")
    texts = folded.where("lead").select("rep", "doc_id", "n", "h", "content")
    resolved = stash(texts.repartition(parts, "h").mapInArrow(_grace, RESOLVED), "exact-groups", compact=True)
    release_shuffles(docs.sparkSession)
    return (
        folded.select("rep", "doc_id", "lead", "sha", "raw")
        .join(resolved, "rep")
        .select(
            "doc_id", "keep_id", "group_size", (F.col("lead") & F.col("keeper")).alias("kept"),
            F.col("sha").alias("text_sha256"), F.col("raw").alias("raw_hash"),
        )
    )


def drop_exact_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The documents that stay, with all their columns; of repeated rows of one id and text, one stays."""
    groups = exact_groups(docs, id_col, text_col)
    number, raw = fresh_names(docs, "_id", "_raw")
    stay = groups.where("kept").select(F.col("doc_id").alias(number), F.col("raw_hash").alias(raw))
    same = (F.col(id_col).cast("long") == F.col(number)) & (F.xxhash64(F.col(text_col)) == F.col(raw))
    kept = docs.join(stay, same).select(*(F.col(f"`{c}`") for c in docs.columns))
    repeated = groups.where("NOT kept AND doc_id = keep_id").limit(1).count()
    return kept.dropDuplicates([id_col, text_col]) if repeated else kept
