"""Approximate nearest neighbours by randomly rotated one-bit codes.

Every vector is scaled to length 1, rotated by a seeded random rotation and reduced to the signs of its components: one
packed bit each, and one correction scalar, the inner product of the vector with its own code.  A query is rotated too and
its components are rounded to a few bits; its inner product with a code is then a sum of counts of common bits, one for
each bit plane of the query.  Divided by the row's scalar it estimates the cosine without bias, within a bound that shrinks
with the square root of the dimension, plus what the rounding can do at most.  A row is reranked, with the exact cosine of
the original vectors in double precision, only where its upper bound reaches the k-th best lower bound of what the task has
seen.

The stated queries go out in blocks of bounded size; each block is compared with every row once, its k best for each query
are written before the next block is read, and a task returns k rows per query at most.  Rows with equal vectors are one
candidate until the reranking, so masses of copies cost little.

Defined results: vectors that are null, empty, of length zero, or that hold null or non-finite components take no part,
neither do rows with a null id; finite components of any size do, as vectors are scaled by a power of two first.  Only
vectors of the same dimension are compared.  Rows that repeat an id are one neighbour, at its nearest vector; queries that
repeat an id are one query with several vectors; no row with the query's own id is its neighbour.  Other columns are
ignored, whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import stash

#: Queries of one block; a block is what a task gets besides its rows.
BLOCK = 16_384
#: Rows whose codes are held at once, and queries compared with them at once.
ROWS, QUERIES = 8192, 256
#: Width of the error bound in standard deviations of the estimate; bit planes that a query's components are rounded to.
WIDTH, PLANES = 3.0, 6


def rotation(dimension: int, seed: int = 5) -> np.ndarray:
    """A random orthogonal matrix."""
    q, r = np.linalg.qr(np.random.default_rng([seed, dimension]).standard_normal((dimension, dimension)))
    return q * np.sign(np.diag(r))


def encode(units: np.ndarray, turn: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sign bits, packed into 64-bit words (rows x words), and correction scalars of unit vectors."""
    rotated = units @ turn
    return _words(rotated > 0), np.abs(rotated).sum(axis=1) / np.sqrt(units.shape[1])


def _words(bits: np.ndarray) -> np.ndarray:
    packed = np.packbits(bits, axis=1, bitorder="little")
    padded = np.zeros((len(bits), -(-packed.shape[1] // 8) * 8), dtype=np.uint8)
    padded[:, : packed.shape[1]] = packed
    return padded.view("<u8")


def bit_planes(queries: np.ndarray, turn: np.ndarray, planes: int = PLANES) -> tuple[list[np.ndarray], np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Rotated unit queries, rounded to ``low + step * number``: the numbers' bit planes (words), low, step, the sums of the
    rounded components, and what the rounding can change an inner product with a code of signs by at most."""
    rotated = queries @ turn
    low = rotated.min(axis=1)
    step = np.maximum((rotated.max(axis=1) - low) / ((1 << planes) - 1), 1e-300)
    number = np.rint((rotated - low[:, None]) / step[:, None]).astype(np.uint8 if planes <= 8 else np.uint16)
    rounded = low[:, None] + step[:, None] * number
    return [_words((number >> p) & 1 == 1) for p in range(planes)], low, step, rounded.sum(axis=1), np.abs(rotated - rounded).sum(axis=1)


def estimate(queries: np.ndarray, words: np.ndarray, scalars: np.ndarray, turn: np.ndarray, width: float = WIDTH) -> tuple[np.ndarray, np.ndarray]:
    """Estimated cosines (queries x rows) and the half-widths of their bounds, from packed bits and scalars alone.

    A component of a code is 2 * bit - 1, so the inner product is twice the sum of a query's components at the set bits, less
    the sum of them all; the former is low * (set bits) + step * (counts of common bits, weighted by plane).
    """
    dimension = turn.shape[0]
    planes, low, step, total, lost = bit_planes(queries, turn)
    ones = np.bitwise_count(words).sum(axis=1, dtype=np.int32)
    common = np.zeros((len(queries), len(words)), dtype=np.int32)
    for p, plane in enumerate(planes):
        for w in range(words.shape[1]):
            common += np.bitwise_count(plane[:, w, None] & words[None, :, w]).astype(np.int32) << p
    at_ones = low[:, None].astype(np.float32) * ones + step[:, None].astype(np.float32) * common
    root = np.float32(np.sqrt(dimension))
    near = (2 * at_ones - total[:, None].astype(np.float32)) / (root * scalars.astype(np.float32))
    spread = np.sqrt(np.maximum(0.0, 1.0 - scalars**2) / scalars**2 / max(1, dimension - 1))
    return near, width * spread[None, :] + lost[:, None] / (root * scalars[None, :]) + 1e-5


def scaled(vectors: np.ndarray) -> np.ndarray:
    """Each vector (last axis) by the power of two that brings its largest component to between 1/2 and 1: nothing is rounded
    but what would be lost beside the largest, and no square overflows or vanishes."""
    return np.ldexp(vectors, -np.frexp(np.abs(vectors).max(axis=-1, keepdims=True))[1])


def _vectors(column: pa.Array) -> list[np.ndarray | None]:
    """Clean vectors, scaled, or None."""
    out: list[np.ndarray | None] = []
    for value in column.to_pylist():
        if not value or None in value:
            out.append(None)
            continue
        vector = np.array(value, dtype=np.float64)
        out.append(scaled(vector) if np.isfinite(vector).all() and vector.any() else None)
    return out


def cosines(query: np.ndarray, rows: np.ndarray) -> np.ndarray:
    """Of scaled vectors; row by row in one order of summation, so equal vectors have equal scores."""
    return (rows * query).sum(axis=1) / (np.sqrt((query * query).sum()) * np.sqrt((rows * rows).sum(axis=1)))


FOUND = "query_id long, vec_id long, score double"


def _scan(block: list[tuple[int, np.ndarray]], k: int, seed: int):
    """Rows against one block of queries."""
    by_dimension: dict[int, tuple[np.ndarray, np.ndarray]] = {}
    for dimension in {len(v) for _, v in block}:
        own = [(i, v) for i, v in block if len(v) == dimension]
        by_dimension[dimension] = np.array([i for i, _ in own]), np.stack([v for _, v in own])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best: dict[tuple[int, int], list[tuple[float, int]]] = {}

        def add(ids: np.ndarray, vectors: np.ndarray) -> None:
            dimension = vectors.shape[1]
            if dimension not in by_dimension:
                return
            query_ids, queries = by_dimension[dimension]
            turn = rotation(dimension, seed)
            distinct, member = np.unique(np.ascontiguousarray(vectors), axis=0, return_inverse=True)
            member = member.ravel()
            order = np.lexsort((ids, member))
            edges = np.searchsorted(member[order], np.arange(len(distinct) + 1))
            repeated = len(np.unique(ids)) < len(ids)  # then the k nearest ids may need any number of vectors
            units = distinct / np.sqrt((distinct * distinct).sum(axis=1))[:, None]
            words, scalars = encode(units, turn)
            for at in range(0, len(queries), QUERIES):
                some = queries[at : at + QUERIES]
                near, half = estimate(some / np.sqrt((some * some).sum(axis=1))[:, None], words, scalars, turn)
                low, high = near - half, near + half
                # The query itself may be among the k best, and so one more than k stays.
                enough = min(k + 1, len(distinct))
                floor = np.partition(low, len(distinct) - enough, axis=1)[:, len(distinct) - enough]
                for row, query in enumerate(some):
                    key = (dimension, at + row)
                    held = best.get(key, [])
                    bar = max(floor[row] if enough > k and not repeated else -2.0, -held[k - 1][0] - 1e-9 if len(held) >= k else -2.0)
                    rerank = np.flatnonzero(high[row] >= bar)
                    if not len(rerank):
                        continue
                    scores = cosines(query, distinct[rerank])
                    own = int(query_ids[at + row])
                    fresh = list(held)
                    most = len(scores) if repeated else k + 1 + len(held)
                    for place in np.argsort(-scores, kind="stable")[:most]:
                        members = order[edges[rerank[place]] : edges[rerank[place] + 1]]
                        fresh.extend((-float(scores[place]), int(i)) for i in ids[members if repeated else members[: k + 1]] if i != own)
                    # Equal scores of different vectors go by id: all that tie with the last taken come along.
                    if len(scores) > most:
                        last = -np.sort(-scores)[most - 1]
                        for place in np.flatnonzero(scores == last):
                            members = order[edges[rerank[place]] : edges[rerank[place] + 1]]
                            fresh.extend((-float(scores[place]), int(i)) for i in ids[members[: k + 1]] if i != own)
                    nearest: dict[int, float] = {}
                    for score, i in sorted(fresh):
                        nearest.setdefault(i, score)
                        if len(nearest) == k:
                            break
                    best[key] = [(score, i) for i, score in nearest.items()]

        for batch in batches:
            found = [(i, v) for i, v in zip(batch.column(0).to_pylist(), _vectors(batch.column(1)), strict=True) if v is not None]
            for dimension in {len(v) for _, v in found}:
                own = [(i, v) for i, v in found if len(v) == dimension]
                for at in range(0, len(own), ROWS):
                    part = own[at : at + ROWS]
                    add(np.array([i for i, _ in part]), np.stack([v for _, v in part]))
        rows = [(int(by_dimension[d][0][q]), i, -s) for (d, q), held in best.items() for s, i in held]
        columns = list(zip(*rows, strict=True)) if rows else [[]] * 3
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.int64(), pa.int64(), pa.float64()), strict=True)], ["query_id", "vec_id", "score"])

    return run


def nearest_neighbours(
    vectors: DataFrame, is_query: Column, k: int = 5, id_col: str = "vec_id", vector_col: str = "embedding", seed: int = 5, block: int = BLOCK
) -> DataFrame:
    """query_id, rank (from 1), vec_id, score: the k nearest of every query by exact cosine, ties to the smaller id."""
    rows = vectors.where(F.col(id_col).isNotNull() & F.col(vector_col).isNotNull())
    rows = rows.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vector_col).cast("array<double>").alias("vector"))
    asked = vectors.where(is_query & F.col(id_col).isNotNull()).select(F.col(id_col).cast("long").alias("vec_id"), F.col(vector_col).cast("array<double>").alias("vector"))
    number = max(1, -(-asked.count() // block))
    found = None
    for part in range(number):  # one block of queries at a time is in the driver
        some = asked.where(F.pmod(F.xxhash64("vec_id"), F.lit(number)) == part) if number > 1 else asked
        held = [(r["vec_id"], v) for r in some.toLocalIterator() for v in _vectors(pa.array([r["vector"]], pa.list_(pa.float64()))) if v is not None]
        one = rows.mapInArrow(_scan(held, k, seed), FOUND).groupBy("query_id", "vec_id").agg(F.max("score").alias("score"))
        one = one if number == 1 else stash(_ranked(one, k), "nearest")
        found = one if found is None else found.unionByName(one)
    return _ranked(found, k) if number == 1 else found


def _ranked(found: DataFrame, k: int) -> DataFrame:
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    ranked = found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)
    return ranked.select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")
