"""SimHash near-duplicates through a hierarchical index in Gray order.

Fingerprints are 64-bit majority votes over the XXH64 hashes of word shingles.  Equal fingerprints fold into one.  Those
within ``distance`` bits agree on some choice of blocks of the 64 bits, so they meet in a bucket of equal blocks.  In
a bucket the fingerprints are sorted by Gray rank, which puts similar bit patterns side by side; runs of neighbours form
nodes that hold the bits all their members share, and runs of nodes form higher nodes.  The bucket is joined with itself
top down: a pair of nodes is dropped, with all that is below, once the bits on which their shared patterns differ exceed
the distance.  Pairs that are linked already are skipped, and a bucket gives a spanning forest, never all pairs.
Classes are the connected components, found by rounds of least-neighbour joins written to the shared folder.

Defined results: null and wordless texts have fingerprint 0 and link like any other; rows with a null id take no part;
repeated rows stay as often as they come.  Other columns are ignored, whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import partial
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import PARTITION_BYTES, as_bytes, fresh_names, input_bytes, partitions_for, release_shuffles, stash

BITS, SEED = 64, 42
#: Words of a shingle under a fingerprint, and the bits in which linked ones differ at most.
FINGERPRINT_WORDS, DISTANCE = 3, 3
#: Children of an index node; node pairs that are expanded at once; members beyond which a bucket is dealt in tiles.
FANOUT, SLICE, TILE = 8, 16_384, 40_000
#: Holders of a shingle up to which all pairs are held against each other at once; bytes of input that the sample of common
#: shingles stands for and its least share; how many common shingles are told to every task.
SMALL, SAMPLE_BYTES, SAMPLE_MOST, COMMON = 8, 16 << 20, 64, 200_000
#: Pairs of holders of a shingle that a task forms at once.
PAIRS = 100_000


# ---------------------------------------------------------------- fingerprints


def _fingerprint(text: bytes | None, words_each: int, digest) -> int:
    words = (text or b"").lower().split()  # lower() changes A-Z only, split() breaks at ASCII white space only
    n = len(words)
    if not n:
        return 0
    if n <= words_each:
        return digest(b" ".join(words))
    count = n - words_each + 1
    shingles = map(b" ".join, zip(*(words[i:] for i in range(words_each)), strict=False))
    hashes = np.fromiter(map(digest, shingles), dtype="<u8", count=count)
    votes = np.zeros(BITS, dtype=np.int64)
    for at in range(0, count, 4096):
        bits = np.unpackbits(hashes[at : at + 4096].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        votes += bits.sum(axis=0, dtype=np.int32)
    return int(np.packbits(2 * votes > count, bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, words_each: int = 3, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, fp (the 64 bits as a long)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        digest = partial(xxhash.xxh64_intdigest, seed=SEED)
        for batch in batches:
            made = np.array([_fingerprint(t, words_each, digest) for t in as_bytes(batch.column(1))], dtype=np.uint64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(made.view(np.int64))], ["doc_id", "fp"])

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).where("doc_id IS NOT NULL")
    return rows.mapInArrow(run, "doc_id long, fp long")


# ---------------------------------------------------------------- the index of one task's buckets


def gray_rank(codes: np.ndarray) -> np.ndarray:
    """The place of each code in Gray order."""
    rank = codes.copy()
    for shift in (1, 2, 4, 8, 16, 32):
        rank ^= rank >> np.uint64(shift)
    return rank


class GrayIndex:
    """Buckets of codes as forests of nodes with shared bits; ``links`` joins every bucket with itself."""

    def __init__(self, buckets: np.ndarray, codes: np.ndarray) -> None:
        self.order = np.lexsort((gray_rank(codes), buckets))
        self.codes = codes[self.order]
        bucket = np.unique(buckets[self.order], return_inverse=True)[1].astype(np.int64)
        self.root = np.arange(len(codes))
        full = np.uint64(0xFFFFFFFFFFFFFFFF)
        self.levels = [{"mask": np.full(len(codes), full), "bits": self.codes, "bucket": bucket, "first": np.arange(len(codes)), "n": np.ones(len(codes), np.int64)}]
        while len(codes):
            below = self.levels[-1]
            edge = np.flatnonzero(np.diff(below["bucket"], prepend=-1))
            if len(edge) == len(below["bucket"]):
                break
            place = np.arange(len(below["bucket"])) - np.repeat(edge, np.diff(np.append(edge, len(below["bucket"]))))
            first = np.flatnonzero(place % FANOUT == 0)
            every = np.bitwise_and.reduceat(below["bits"], first)
            some = np.bitwise_or.reduceat(below["bits"], first)
            mask = np.bitwise_and.reduceat(below["mask"], first) & ~(every ^ some)
            self.levels.append({"mask": mask, "bits": every & mask, "bucket": below["bucket"][first], "first": first, "n": np.diff(np.append(first, len(below["bucket"])))})

    def _settle(self) -> None:
        while True:
            up = self.root[self.root]
            if np.array_equal(up, self.root):
                return
            self.root = up

    def _unite(self, a: np.ndarray, b: np.ndarray) -> None:
        while True:
            ra, rb = self.root[a], self.root[b]
            apart = ra != rb
            if not apart.any():
                return
            a, b, ra, rb = a[apart], b[apart], ra[apart], rb[apart]
            np.minimum.at(self.root, np.maximum(ra, rb), np.minimum(ra, rb))
            self._settle()

    def _uniform(self) -> list[np.ndarray]:
        """For each level's nodes: the one class of all below, or -1."""
        low = high = self.root
        out = [self.root]
        for level in self.levels[1:]:
            low, high = np.minimum.reduceat(low, level["first"]), np.maximum.reduceat(high, level["first"])
            out.append(np.where(low == high, low, -1))
        return out

    def links(self, distance: int) -> None:
        top = len(self.levels) - 1
        if top < 1:
            return
        roots = np.flatnonzero(np.ones(len(self.levels[top]["mask"]), bool))
        stack = [(top, roots[at : at + SLICE], roots[at : at + SLICE]) for at in range(0, len(roots), SLICE)]
        grid = np.arange(FANOUT)
        left, right = np.repeat(grid, FANOUT), np.tile(grid, FANOUT)
        uniform = self._uniform()
        while stack:
            depth, a, b = stack.pop()
            joined = (uniform[depth][a] == uniform[depth][b]) & (uniform[depth][a] >= 0)
            a, b = a[~joined], b[~joined]
            level, below = self.levels[depth], self.levels[depth - 1]
            ca, cb = level["first"][a][:, None] + left, level["first"][b][:, None] + right
            fits = (left < level["n"][a][:, None]) & (right < level["n"][b][:, None]) & (ca <= cb if depth > 1 else ca < cb)
            ca, cb = ca[fits], cb[fits]
            differ = np.bitwise_count((below["bits"][ca] ^ below["bits"][cb]) & below["mask"][ca] & below["mask"][cb])
            near = differ <= distance
            ca, cb = ca[near], cb[near]
            if depth == 1:
                if len(ca):
                    self._unite(ca, cb)
                    uniform = self._uniform()
            else:
                single = (ca == cb) & (below["n"][ca] == 1) & (below["mask"][ca] == np.uint64(0xFFFFFFFFFFFFFFFF))
                ca, cb = ca[~single], cb[~single]
                stack.extend((depth - 1, ca[at : at + SLICE], cb[at : at + SLICE]) for at in range(0, len(ca), SLICE))


def _join_buckets(distance: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts = [tuple(batch.column(i).to_numpy(zero_copy_only=False) for i in range(4)) for batch in batches]
        if not parts:
            return
        keys, tiles, codes, reps = (np.concatenate(x) for x in zip(*parts, strict=True))
        keys = keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + tiles.astype(np.uint64)
        many = np.unique(keys, return_inverse=True, return_counts=True)
        shared = many[2][many[1]] > 1
        if not shared.any():
            return
        index = GrayIndex(keys[shared], codes[shared].view(np.uint64))
        index.links(distance)
        reps = reps[shared][index.order]
        linked = np.flatnonzero(index.root != np.arange(len(reps)))
        yield pa.RecordBatch.from_arrays([pa.array(reps[linked]), pa.array(reps[index.root[linked]])], ["a", "b"])

    return run


def block_choice(rows: int, distance: int) -> list[list[tuple[int, int]]]:
    """Choices of bit ranges such that codes within the distance agree on one choice: blocks minus ``distance`` of them.

    More, narrower blocks as the table grows, so that a bucket of unrelated codes stays small.
    """
    for blocks in range(distance + 1, distance + 5):
        cuts = [round(i * BITS / blocks) for i in range(blocks + 1)]
        kept = blocks - distance
        if rows / 2.0 ** (BITS * kept / blocks) <= 512 or blocks == distance + 4:
            return [[(cuts[i], cuts[i + 1]) for i in chosen] for chosen in combinations(range(blocks), kept)]
    raise AssertionError


def near_links(codes: DataFrame, distance: int = 3) -> DataFrame:
    """a, b: representatives of codes (distinct fp, rep) in spanning forests of all pairs within the distance."""
    parts = max(partitions_for(codes), -(-codes.count() // 100_000))
    choices = block_choice(codes.count(), distance)
    keys = []
    for number, ranges in enumerate(choices):
        key = F.lit(0).cast("long")
        for low, high in ranges:
            width = high - low
            key = F.shiftleft(key, width).bitwiseOR(F.shiftrightunsigned("fp", low).bitwiseAND(F.lit((1 << width) - 1).cast("long")))
        keys.append(F.xxhash64(F.lit(number), key))
    rows = codes.select("fp", "rep", F.explode(F.array(*keys)).alias("key"))
    hot = rows.groupBy("key").agg(F.count("*").alias("n")).where(F.col("n") > TILE)
    hot = hot.select("key", F.ceil(F.col("n") / TILE).cast("int").alias("tiles"))
    if hot.limit(1).count():  # buckets too large for a task: every two tiles of one meet
        rows = rows.join(hot, "key", "left")
        own = F.pmod(F.xxhash64("fp"), F.col("tiles")).cast("int")
        meets = F.transform(F.sequence(F.lit(0), F.col("tiles") - 1), lambda t: F.least(t, F.col("own")) * 65536 + F.greatest(t, F.col("own")))
        rows = rows.withColumn("own", own).withColumn("tile", F.explode(F.when(F.col("tiles").isNull(), F.array(F.lit(0))).otherwise(meets)))
    else:
        rows = rows.withColumn("tile", F.lit(0))
    dealt = rows.select("key", F.col("tile").cast("int").alias("tile"), "fp", "rep").repartition(parts, "key", "tile")
    return dealt.mapInArrow(_join_buckets(distance), "a long, b long")


# ---------------------------------------------------------------- components


def least_members(edges: DataFrame) -> DataFrame:
    """v, least: the least vertex that each vertex of an edge can reach.

    Each round, every vertex takes the least label among its neighbours', then the label of its label; rounds are
    written to the shared folder, and end when no label changes.
    """
    both = edges.select(F.col("a").alias("v"), F.col("b").alias("w")).union(edges.select(F.col("b").alias("v"), F.col("a").alias("w")))
    both = stash(both.where("v <> w").distinct(), "links")
    labels = stash(both.groupBy("v").agg(F.least(F.col("v"), F.min("w")).alias("least")), "labels")
    while True:
        offered = both.join(labels.select(F.col("v").alias("w"), F.col("least").alias("l")), "w").groupBy("v").agg(F.min("l").alias("l"))
        lowered = labels.join(offered, "v").select("v", "least", F.least("least", "l").alias("low"))
        jump = labels.select(F.col("v").alias("low"), F.col("least").alias("far"))
        after = stash(lowered.join(jump, "low", "left").select("v", F.least("low", F.coalesce("far", "low")).alias("now"), "least"), "labels")
        changed = after.where("now <> least").limit(1).count()
        labels = after.select("v", F.col("now").alias("least"))
        if not changed:
            return labels


def near_duplicates(docs: DataFrame, words_each: int = FINGERPRINT_WORDS, distance: int = DISTANCE, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, fingerprint (16 hex digits), component_id (the least doc_id reachable over links)."""
    spark = docs.sparkSession
    marked = stash(fingerprints(docs, words_each, id_col, text_col), "fingerprints", compact=True)
    codes = stash(marked.groupBy("fp").agg(F.min("doc_id").alias("rep")), "codes")
    links = stash(near_links(codes, distance), "near-links", compact=True)
    release_shuffles(spark)
    components = least_members(links)
    classes = codes.join(components, codes["rep"] == components["v"], "left").select("fp", F.coalesce("least", "rep").alias("component_id"))
    classes = stash(classes, "classes")
    release_shuffles(spark)
    return marked.join(classes, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


# ---------------------------------------------------------------- near copies by shared shingles


def _shingles(text: bytes | None, words_each: int) -> np.ndarray:
    """The different shingle hashes of a text, ascending; a shorter text is its own shingle."""
    words = (text or b"").lower().split()
    many = len(words) > words_each
    shingles = map(b" ".join, zip(*(words[i:] for i in range(words_each)), strict=False)) if many else [b" ".join(words)]
    return np.unique(np.fromiter(map(xxhash.xxh64_intdigest, shingles), dtype="<u8"))


#: Least width of a parity map in bits.
LEAST_WIDTH = 512


def _parities(found: np.ndarray) -> bytes:
    """For each place of a map of a power of two of bits, at least one for each member: whether an odd number of members fall there."""
    width = max(LEAST_WIDTH, 1 << (len(found) - 1).bit_length())
    hit = np.bincount((found & np.uint64(width - 1)).astype(np.int64), minlength=width) & 1
    return np.packbits(hit.astype(np.uint8), bitorder="little").tobytes()


def _digests(words_each: int, every: int):
    """For each text its fingerprint, a digest, the size and the parity map of its set and, for one set in ``every``, the set."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        none = np.empty(0, dtype="<u8")
        digest = partial(xxhash.xxh64_intdigest, seed=SEED)
        for batch in batches:
            digests, sample, sizes, maps, codes = [], [none], [], [], []
            for text in as_bytes(batch.column(1)):
                codes.append(_fingerprint(text, FINGERPRINT_WORDS, digest))
                found = _shingles(text, words_each)
                sizes.append(len(found))
                maps.append(_parities(found))
                digests.append(xxhash.xxh3_128_digest(found.tobytes()))
                sample.append(none if int.from_bytes(digests[-1][:8], "little") % every else found)
            ends = pa.array(np.cumsum([len(x) for x in sample]), pa.int32())
            lists = pa.ListArray.from_arrays(ends, pa.array(np.concatenate(sample).view(np.int64)))
            columns = [batch.column(0), pa.array(digests, pa.binary()), lists, pa.array(sizes, pa.int32()), pa.array(maps, pa.binary()), pa.array(np.array(codes, dtype=np.uint64).view(np.int64))]
            yield pa.RecordBatch.from_arrays(columns, ["id", "digest", "sample", "size", "parity", "fp"])

    return run


def _prefixes(words_each: int, similarity: float, common: np.ndarray, counts: np.ndarray, every: int):
    """key, tile, id, size, place: the first shingles of each set, rare before common, of which two sets as similar as
    ``similarity`` share one at least."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys, tiles, sizes, places, kept = [], [], [], [], []
            ids = batch.column(0).to_numpy(zero_copy_only=False)
            mixed = (ids.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(33)
            for at, text in enumerate(as_bytes(batch.column(1))):
                found = _shingles(text, words_each)
                size = len(found)
                first = size - int(np.ceil(similarity * size - 1e-6)) + 1
                tile = np.zeros(size, dtype=np.int32)
                if len(common):
                    place = np.minimum(np.searchsorted(common, found), len(common) - 1)
                    seen = np.where(common[place] == found, counts[place], 0)
                    parts = 1 + seen * every // TILE
                    tile = np.where(parts > 1, 1 + (mixed[at] % parts.astype(np.uint64)).astype(np.int32), 0).astype(np.int32)
                    order = np.argsort(seen, kind="stable")
                    found, tile = found[order], tile[order]
                first = min(first, size)
                keys.append(found[:first])
                tiles.append(tile[:first])
                sizes.append(np.full(first, size, dtype=np.int32))
                places.append(np.arange(first, dtype=np.int32))
                kept.append(np.full(first, ids[at], dtype=np.int64))
            if keys:
                columns = (np.concatenate(keys).view(np.int64), *(np.concatenate(x) for x in (tiles, kept, sizes, places)))
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in columns], ["key", "tile", "id", "size", "place"])

    return run


def _may_match(similarity: float, size: np.ndarray, place: np.ndarray, x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Whether sets that first meet at these places can still share enough; every similar pair passes where it first meets."""
    nx, ny = size[x].astype(np.int64), size[y].astype(np.int64)
    wanted = np.ceil(similarity / (1 + similarity) * (nx + ny) - 1e-6)
    return (np.minimum(nx, ny) >= similarity * np.maximum(nx, ny) - 1e-6) & (np.minimum(nx - place[x], ny - place[y]) >= wanted)


def _columns(batches: Iterator[pa.RecordBatch], names: list[str]) -> list[np.ndarray] | None:
    parts = [[batch.column(name).to_numpy(zero_copy_only=False) for name in names] for batch in batches]
    return [np.concatenate(x) for x in zip(*parts, strict=True)] if parts else None


def _pair_batch(ids: np.ndarray, x: np.ndarray, y: np.ndarray) -> np.ndarray:
    a, b = np.maximum(ids[x], ids[y]), np.minimum(ids[x], ids[y])
    return np.unique(np.stack([a, b], axis=1)[a != b], axis=0)


def _meet(similarity: float):
    """Holders of equal shingles: all pairs of few; of many, each with three leaders (least, greatest, a random id), and
    the rows themselves (with ``key``) for ``_meet_rest``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got = _columns(batches, ["key", "tile", "id", "size", "place"])
        if got is None:
            return
        key, tile, ids, size, place = got
        order = np.lexsort((ids, tile, key))
        key, tile, ids, size, place = (x[order] for x in (key, tile, ids, size, place))
        edge = np.append(True, (np.diff(key) != 0) | (np.diff(tile) != 0))
        start, group = np.flatnonzero(edge), np.cumsum(edge) - 1
        held = np.diff(np.append(start, len(key)))[group]
        pairs = []
        few = np.flatnonzero((held > 1) & (held <= SMALL))
        for step in range(1, SMALL):
            x = few[few + step < len(key)]
            x = x[group[x] == group[x + step]]
            pairs.append((x, x + step))
        many = np.flatnonzero((held > SMALL) | (tile > 0))  # a dealt shingle has holders in other tiles
        if len(many):
            mixed = (ids.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(20)
            at_random = np.lexsort((mixed, group))[start]
            last = np.append(start[1:], len(key)) - 1
            pairs += [(many, leaders[group[many]]) for leaders in (start, last, at_random)]
        x, y = (np.concatenate(z) for z in zip(*pairs, strict=True))
        fits = _may_match(similarity, size, place, x, y)
        found = _pair_batch(ids, x[fits], y[fits])
        none = pa.nulls(len(found), pa.int64())
        small = pa.nulls(len(found), pa.int32())
        names = ["a", "b", "key", "size", "place"]
        yield pa.RecordBatch.from_arrays([pa.array(found[:, 0]), pa.array(found[:, 1]), none, small, small], names)
        rows = [pa.array(ids[many]), pa.nulls(len(many), pa.int64()), *(pa.array(x[many]) for x in (key, size, place))]
        yield pa.RecordBatch.from_arrays(rows, names)

    return run


def _folded(parity: bytes) -> bytes:
    """A parity map at the least width: halves laid over each other, which adds no differing bit."""
    while 8 * len(parity) > LEAST_WIDTH:
        half = len(parity) // 2
        parity = (int.from_bytes(parity[:half], "little") ^ int.from_bytes(parity[half:], "little")).to_bytes(half, "little")
    return parity


def _meet_rest(similarity: float):
    """All pairs of holders of a shingle that are not in one class yet and whose parity maps, at the least width, are close.

    The maps are compared where the holders meet: a text that shares a shingle with a large class of others makes no row
    for each of these.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got = _columns(batches, ["key", "tile", "id", "size", "place", "label", "parity"])
        if got is None:
            return
        key, tile, ids, size, place, label, parity = got
        order = np.lexsort((ids, size, tile, key))
        key, tile, ids, size, place, label, parity = (x[order] for x in (key, tile, ids, size, place, label, parity))
        maps = np.frombuffer(b"".join(map(_folded, parity)), dtype="<u8").reshape(len(ids), -1)
        start = np.flatnonzero(np.append(True, (np.diff(key) != 0) | (np.diff(tile) != 0)))
        pairs, waiting = [], 0
        for low, high in zip(start, np.append(start[1:], len(key)), strict=True):
            ends = np.searchsorted(size[low:high], size[low:high] / similarity + 1e-6, side="right") + low
            at = low
            while at < high:  # members are sorted by size: each meets the later ones that are not too large
                until = min(high, at + max(1, PAIRS // int(high - low)))
                span = ends[at - low : until - low] - np.arange(at, until) - 1
                x = np.repeat(np.arange(at, until), span)
                if len(x):
                    first = np.cumsum(np.append(0, span))[:-1]
                    y = np.arange(len(x)) - first[x - at] + x + 1
                    apart = label[x] != label[y]
                    x, y = x[apart], y[apart]
                    fits = _may_match(similarity, size, place, x, y)
                    x, y = x[fits], y[fits]
                    close = np.bitwise_count(maps[x] ^ maps[y]).sum(axis=1, dtype=np.int64) <= _most_apart(similarity, size[x], size[y])
                    pairs.append(_pair_batch(ids, x[close], y[close]))
                    waiting += len(pairs[-1])
                at = until
                if waiting > PAIRS or (at == high == len(key) and waiting):
                    found = np.unique(np.concatenate(pairs), axis=0)
                    yield pa.RecordBatch.from_arrays([pa.array(found[:, 0]), pa.array(found[:, 1])], ["a", "b"])
                    pairs, waiting = [], 0

    return run


def _rest(many: DataFrame, linked: DataFrame, marked: DataFrame, similarity: float) -> DataFrame:
    """a, b: candidates of shingles with many holders that the leaders left in different classes."""
    labels = least_members(linked)
    rows = many.join(labels, many["id"] == labels["v"], "left").select("key", "id", "size", "place", F.coalesce("least", "id").alias("label"))
    rows = stash(rows, "near-many", compact=True)
    keys = rows.groupBy("key").agg(F.count("*").alias("n"), F.min("label").alias("low"), F.max("label").alias("high")).where("low <> high")
    rows = rows.join(keys.select("key", F.ceil(F.col("n") / TILE).cast("int").alias("tiles")), "key")
    rows = rows.join(marked.select("id", "parity"), "id").withColumn("own", F.pmod(F.xxhash64("id"), F.col("tiles")).cast("int"))
    meets = F.transform(F.sequence(F.lit(0), F.col("tiles") - 1), lambda t: F.least(t, F.col("own")) * 65536 + F.greatest(t, F.col("own")))
    dealt = rows.withColumn("tile", F.explode(meets)).select("key", "tile", "id", "size", "place", "label", "parity")
    dealt = dealt.repartition(partitions_for(rows, PARTITION_BYTES // 4), "key", "tile")
    return dealt.mapInArrow(_meet_rest(similarity), "a long, b long").distinct()


def _most_apart(similarity: float, nx: np.ndarray, ny: np.ndarray) -> np.ndarray:
    """How many members two similar sets of these sizes may have that are not shared."""
    return np.floor((1 - similarity) / (1 + similarity) * (nx.astype(np.int64) + ny) + 1e-6).astype(np.int64)


def _close_maps(similarity: float):
    """Pairs whose parity maps differ in no more places than the sets of a similar pair have members that are not shared."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sizes = [batch.column(i).to_numpy(zero_copy_only=False).astype(np.int64) for i in (2, 3)]
            most = _most_apart(similarity, *sizes)
            apart = []
            for x, y in zip(batch.column(4).to_pylist(), batch.column(5).to_pylist(), strict=True):
                short, width = sorted((len(x), len(y)))
                x, y = int.from_bytes(x, "little"), int.from_bytes(y, "little")
                differing = x ^ y
                while width > short:  # a map of half the width is one half laid over the other
                    width //= 2
                    differing = (differing >> 8 * width) ^ (differing & ((1 << 8 * width) - 1))
                apart.append(differing.bit_count())
            mask = pa.array(np.array(apart, dtype=np.int64) <= most)
            yield pa.RecordBatch.from_arrays([batch.column(i).filter(mask) for i in range(2)], ["a", "b"])

    return run


def _plausible(edges: DataFrame, marked: DataFrame, similarity: float) -> DataFrame:
    """The edges a, b whose parity maps allow that the sets are similar: every similar pair stays, few others do.

    A member of one set only flips one bit between the maps and a shared one none, so the differing bits are at most the
    members that are not shared.  A map has about one bit for each member, where the set itself has forty.
    """
    side = lambda end: marked.select(F.col("id").alias(end), F.col("size").alias(f"n{end}"), F.col("parity").alias(f"m{end}"))
    pairs = edges.join(side("a"), "a").join(side("b"), "b").select("a", "b", "na", "nb", "ma", "mb")
    return pairs.mapInArrow(_close_maps(similarity), "a long, b long")


#: Bytes of a shingle's hash that travel for the check; sets of many thousands agree by chance in none of 2^40.
HASH_BYTES = 5


def _shingle_sets(words_each: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sets = [_shingles(text, words_each).view(np.uint8).reshape(-1, 8)[:, 8 - HASH_BYTES :].tobytes() for text in as_bytes(batch.column(1))]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sets, pa.binary())], ["id", "shingles"])

    return run


def _numbers(packed: bytes) -> np.ndarray:
    out = np.zeros((len(packed) // HASH_BYTES, 8), dtype=np.uint8)
    out[:, :HASH_BYTES] = np.frombuffer(packed, np.uint8).reshape(-1, HASH_BYTES)
    return out.view("<u8").ravel()


def _similar(similarity: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = []
            for x, y in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                small, large = sorted((len(x) // HASH_BYTES, len(y) // HASH_BYTES))
                common = len(np.intersect1d(_numbers(x), _numbers(y))) if small >= similarity * large else 0
                keep.append(common >= similarity * (small + large - common))
            mask = pa.array(keep, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column(i).filter(mask) for i in range(2)], ["a", "b"])

    return run


def _checked(texts: DataFrame, edges: DataFrame, words_each: int, similarity: float) -> DataFrame:
    """The edges a, b whose shingle sets are similar.  The set of an edge's a goes to its b."""
    wanted = edges.select(F.col("a").alias("id")).unionByName(edges.select(F.col("b").alias("id"))).distinct()
    wanted = stash(wanted, "near-wanted", compact=True)  # of a known size: while it is small, the texts stay where they are
    sets = stash(texts.join(wanted, "id", "left_semi").mapInArrow(_shingle_sets(words_each), "id long, shingles binary"), "shingle-sets", compact=True)
    release_shuffles(texts.sparkSession)
    left = sets.select(F.col("id").alias("a"), F.col("shingles").alias("sa")).join(edges.select("a").distinct(), "a", "left_semi")
    right = sets.select(F.col("id").alias("b"), F.col("shingles").alias("sb")).join(edges.select("b").distinct(), "b", "left_semi")
    pairs = edges.join(left, "a").join(right, "b").select("a", "b", "sa", "sb")
    linked = stash(pairs.mapInArrow(_similar(similarity), "a long, b long"), "near-linked", compact=True)
    release_shuffles(texts.sparkSession)
    return linked


def _fingerprint_pairs(marked: DataFrame) -> DataFrame:
    """a, b: links of fingerprints (equal ones to the least id, the rest by the index in Gray order), as spanning forests."""
    codes = stash(marked.groupBy("fp").agg(F.min("id").alias("rep")), "near-codes", compact=True)
    equal = marked.join(codes, "fp").where("id <> rep").select(F.col("id").alias("a"), F.col("rep").alias("b"))
    links = near_links(codes, DISTANCE).select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    return stash(equal.unionByName(links).distinct(), "near-links", compact=True)


def _apart(pairs: DataFrame, label: DataFrame) -> DataFrame:
    """a, b, low, high: the pairs whose ends are in different classes, and the two classes."""
    of = lambda end: label.select(F.col("v").alias(end), F.col("least").alias(f"of_{end}"))
    ends = F.coalesce("of_a", "a"), F.coalesce("of_b", "b")
    known = pairs.join(of("a"), "a", "left").join(of("b"), "b", "left").where(ends[0] != ends[1])
    return known.select("a", "b", F.least(*ends).alias("low"), F.greatest(*ends).alias("high"))


def near_copy_classes(docs: DataFrame, words_each: int = 5, similarity: float = 0.8, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, component_id of the documents that have a near copy: shingle sets whose shared part of the union reaches
    ``similarity``.

    Equal sets (by a 128-bit digest) fold into one first.  The first candidates are the links of SimHash fingerprints, found
    through the index above and checked on the shingles; what they join is not held against each other again.  Pairs that
    differ in more bits come from the shingles themselves: with the shingles of every set in one order, two similar sets
    share one of their first few, so no similar pair goes unseen, whatever the edit.  Common shingles, known from a sample,
    come last in that order; the sample decides the work, never the result.
    Candidates go whose parity maps differ too much for similar sets; every other link is checked on the shingles: first
    each text's candidate with the least id alone, which settles most members of a class at one comparison each; then the
    candidates that this left in different classes.  Of more than eight holders of a shingle, candidates are those with
    three of them; what is then still in different classes meets pairwise, so that no candidate is left unchecked.
    """
    spark = docs.sparkSession
    texts = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text")).where("id IS NOT NULL")
    size = input_bytes(docs) or SAMPLE_BYTES
    every = min(SAMPLE_MOST, max(1, size // SAMPLE_BYTES))
    marked = stash(texts.mapInArrow(_digests(words_each, every), "id long, digest binary, sample array<long>, size int, parity binary, fp long"), "near-digests")
    seen = marked.select(F.explode("sample").alias("key")).groupBy("key").agg(F.count("*").alias("n")).where("n > 2")
    seen = seen.orderBy(F.desc("n"), "key").limit(COMMON).toArrow()
    common, counts = seen["key"].to_numpy().view(np.uint64), seen["n"].to_numpy()
    order = np.argsort(common)
    codes = stash(marked.groupBy("digest").agg(F.min("id").alias("rep")), "near-codes")
    prefix = _prefixes(words_each, similarity, common[order], counts[order], every)
    same = stash(marked.join(codes, "digest").where("id <> rep").select(F.col("id").alias("a"), F.col("rep").alias("b")), "near-same", compact=True)
    idle = same.select(F.col("a").alias("id")).join(codes.select(F.col("rep").alias("id")), "id", "left_anti").distinct()
    idle = stash(idle, "near-idle", compact=True)
    alike = _fingerprint_pairs(marked.join(idle, "id", "left_anti"))
    alike = stash(_plausible(alike, marked, similarity), "near-alike", compact=True)
    linked = stash(_checked(texts, alike, words_each, similarity).unionByName(same), "near-linked", compact=True)
    label = least_members(linked)
    rows = texts.join(idle, "id", "left_anti").mapInArrow(prefix, "key long, tile int, id long, size int, place int")
    met = rows.repartition(partitions_for(docs, PARTITION_BYTES // 4), "key", "tile").mapInArrow(_meet(similarity), "a long, b long, key long, size int, place int")
    met = stash(met, "near-met", compact=True)
    release_shuffles(spark)
    pairs = _apart(met.where("key IS NULL").select("a", "b").distinct(), label).select("a", "b")
    pairs = stash(_plausible(pairs, marked, similarity), "near-candidates", compact=True)
    first = stash(pairs.groupBy("a").agg(F.min("b").alias("b")), "near-first", compact=True)
    release_shuffles(spark)
    linked = stash(_checked(texts, first, words_each, similarity).unionByName(linked), "near-linked", compact=True)
    others = _apart(pairs.join(first, ["a", "b"], "left_anti"), least_members(linked)).select("a", "b")
    others = stash(others, "near-others", compact=True)
    release_shuffles(spark)
    if others.limit(1).count():
        linked = linked.unionByName(_checked(texts, others, words_each, similarity))
    many = met.where("key IS NOT NULL").select(F.col("a").alias("id"), "key", "size", "place")
    if many.limit(1).count():
        left = stash(_rest(many, linked, marked, similarity), "near-met-rest", compact=True)
        left = stash(_plausible(left, marked, similarity), "near-rest", compact=True)
        release_shuffles(spark)
        both = _apart(left, least_members(linked))
        one = stash(both.groupBy("low", "high").agg(F.min(F.struct("a", "b")).alias("e")).select("e.a", "e.b"), "near-first", compact=True)
        linked = stash(_checked(texts, one, words_each, similarity).unionByName(linked), "near-linked", compact=True)
        others = _apart(left.join(one, ["a", "b"], "left_anti"), least_members(linked)).select("a", "b")
        others = stash(others, "near-others", compact=True)
        if others.limit(1).count():
            linked = linked.unionByName(_checked(texts, others, words_each, similarity))
    return least_members(linked).select(F.col("v").alias("doc_id"), F.col("least").alias("component_id"))


def drop_near_copies(docs: DataFrame, words_each: int = 5, similarity: float = 0.8, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One document of each class of near copies, the one with the least id, and all others, with all columns."""
    classes = near_copy_classes(docs, words_each, similarity, id_col, text_col)
    (number,) = fresh_names(docs, "_id")
    gone = stash(classes.where("doc_id <> component_id").select(F.col("doc_id").alias(number)).distinct(), "near-gone")
    return docs.join(gone, F.col(id_col).cast("long") == F.col(number), "left_anti")
