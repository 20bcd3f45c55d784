"""Language identification: sparse multinomial logistic regression on TF-IDF character n-grams.

Document frequencies are counted over all training documents.  The weights are learned by follow-the-regularised-leader
with elastic-net penalties on a sample of bounded size, and a temperature is fitted on documents kept out of it.
Prediction reads whole texts in Arrow batches.

N-grams of one to three characters, lower-cased, are hashed into ``2 ** bits`` columns; characters that are not letters
count as one blank, runs of blanks as one.  A text's vector is its n-grams' shares times their IDF, scaled to length 1.

Defined results: null texts and texts without a letter are ``und`` with score 0; rows with a null id take no part;
with no training document at all, every text is ``und``.  Other columns are ignored, whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: So many training documents at most are learned from, an equal share of each language (one at least): those with the
#: smallest hashes.  Languages and document frequencies are those of all training documents, predictions cover all
#: documents, and texts are read whole everywhere.
SAMPLE_DOCS = 3000
UNKNOWN = "und"


@dataclass(frozen=True)
class FtrlSettings:
    bits: int = 15
    alpha: float = 2.0
    beta: float = 1.0
    l1: float = 0.0005
    l2: float = 0.0005
    epochs: int = 4


# ---------------------------------------------------------------- n-grams of many texts at once


def _classes() -> np.ndarray:
    """For every code point below 2^16: its lower-case letter, or a blank."""
    table = np.full(1 << 16, 32, dtype=np.uint32)
    for point in range(1 << 16):
        char = chr(point)
        if char.isalpha():
            low = char.lower()
            table[point] = ord(low[0])
    return table


def _letters(texts: list[str], table: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Code points of all texts, one blank before each and between words; and the text that each belongs to."""
    joined = "\0".join(texts)
    points = np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
    split = points == 0
    if split.sum() != len(texts) - 1:  # a text holds the separator itself
        return _letters([t.replace("\0", " ") for t in texts], table)
    owner = np.zeros(len(points), dtype=np.int32)
    np.cumsum(split, out=owner)
    high = points >= 1 << 16
    low = table[np.where(high, 32, points)]
    if high.any():
        low[high] = [ord(c.lower()[0]) if c.isalpha() else 32 for c in map(chr, points[high])]
    keep = np.ones(len(low), dtype=bool)
    keep[1:] = (low[1:] != 32) | (low[:-1] != 32)
    keep |= split
    return low[keep], owner[keep]


def _columns(points: np.ndarray, owner: np.ndarray, bits: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Hashed n-gram columns and the texts they belong to, for n = 1, 2, 3."""
    mask = np.uint32((1 << bits) - 1)
    shift = np.uint32(32 - bits)
    salt = np.uint32(0x9E3779B1)
    gram = points * salt
    for n in (1, 2, 3):
        if n > 1:
            if len(points) < n:
                return
            gram = (gram[: len(points) - n + 1] ^ (gram[: len(points) - n + 1] >> np.uint32(15))) * np.uint32(0x85EBCA77) + points[n - 1 :] * salt
        inside = owner[: len(gram)] == owner[n - 1 :]
        yield ((gram ^ (gram >> np.uint32(13))) * np.uint32(0xC2B2AE3D) >> shift & mask)[inside], owner[: len(gram)][inside]


def _chunks(texts: list[str], most: int = 400_000) -> Iterator[tuple[int, list[str]]]:
    """Runs of texts of bounded length together; a long text is a run of its own."""
    start, size = 0, 0
    for at, text in enumerate(texts):
        if at > start and size + len(text) > most:
            yield start, texts[start:at]
            start, size = at, 0
        size += len(text)
    if start < len(texts):
        yield start, texts[start:]


def _sparse(texts: list[str], table: np.ndarray, idf: np.ndarray, bits: int) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(text, columns, values) of each text that has letters."""
    for start, run in _chunks(texts):
        points, owner = _letters(run, table)
        parts = list(_columns(points, owner, bits))
        keys = np.concatenate([o.astype(np.int64) << bits | c for c, o in parts])
        keys, counts = np.unique(keys, return_counts=True)
        texts_of, columns = keys >> bits, keys & ((1 << bits) - 1)
        values = counts * idf[columns]
        edges = np.searchsorted(texts_of, np.arange(len(run) + 1))
        for at, (a, b) in enumerate(zip(edges[:-1], edges[1:], strict=True)):
            norm = float(np.sqrt((values[a:b] ** 2).sum()))
            if norm > 0:
                yield start + at, columns[a:b], values[a:b] / norm


# ---------------------------------------------------------------- the model


@dataclass
class LanguageModel:
    languages: list[str]
    weights: np.ndarray  # columns x languages
    idf: np.ndarray
    temperature: float
    bits: int

    def predict(self, texts: list[str | None], table: np.ndarray) -> tuple[list[str], np.ndarray]:
        """Labels and calibrated probabilities; sums over n-grams, so no n-gram table of a text is made but its counts."""
        labels, scores = [UNKNOWN] * len(texts), np.zeros(len(texts))
        if not self.languages:
            return labels, scores
        plain = [t or "" for t in texts]
        size = 1 << self.bits
        for start, run in _chunks(plain):
            points, owner = _letters(run, table)
            has = np.bincount(owner[points != 32], minlength=len(run)) > 0
            parts = list(_columns(points, owner, self.bits))
            columns = np.concatenate([c for c, _ in parts]).astype(np.int64)
            owners = np.concatenate([o for _, o in parts])
            order = np.argsort(owners, kind="stable")
            edges = np.searchsorted(owners[order], np.arange(len(run) + 1))
            columns = columns[order]
            for at in np.flatnonzero(has):
                counts = np.bincount(columns[edges[at] : edges[at + 1]], minlength=size)
                used = np.flatnonzero(counts)
                values = counts[used] * self.idf[used]
                logits = values @ self.weights[used] / np.sqrt((values**2).sum()) / self.temperature
                p = np.exp(logits - logits.max())
                p /= p.sum()
                best = int(p.argmax())
                labels[start + at], scores[start + at] = self.languages[best], p[best]
        return labels, scores


def _train(rows: list[tuple[np.ndarray, np.ndarray, int]], classes: int, how: FtrlSettings, seed: int = 11) -> np.ndarray:
    """Per-coordinate follow-the-regularised-leader; the L1 term keeps most weights at zero."""
    size = 1 << how.bits
    z, n, w = (np.zeros((size, classes)) for _ in range(3))
    rng = np.random.default_rng(seed)
    for _ in range(how.epochs):
        for at in rng.permutation(len(rows)):
            columns, values, label = rows[at]
            zc, nc = z[columns], n[columns]
            wc = -(zc - np.sign(zc) * how.l1) / ((how.beta + np.sqrt(nc)) / how.alpha + how.l2)
            wc[np.abs(zc) <= how.l1] = 0.0
            logits = values @ wc
            p = np.exp(logits - logits.max())
            p /= p.sum()
            p[label] -= 1.0
            g = values[:, None] * p
            sigma = (np.sqrt(nc + g * g) - np.sqrt(nc)) / how.alpha
            z[columns] = zc + g - sigma * wc
            n[columns] = nc + g * g
    w = -(z - np.sign(z) * how.l1) / ((how.beta + np.sqrt(n)) / how.alpha + how.l2)
    w[np.abs(z) <= how.l1] = 0.0
    return w


def _temperature(rows: list[tuple[np.ndarray, np.ndarray, int]], weights: np.ndarray) -> float:
    """The temperature with the least log loss on rows that were not learned from."""
    if not rows:
        return 1.0
    logits = np.stack([values @ weights[columns] for columns, values, _ in rows])
    labels = np.array([label for _, _, label in rows])

    def loss(t: float) -> float:
        x = logits / t
        x = x - x.max(axis=1, keepdims=True)
        return float((np.log(np.exp(x).sum(axis=1)) - x[np.arange(len(x)), labels]).mean())

    grid = np.exp(np.linspace(np.log(0.05), np.log(10.0), 80))
    return float(grid[int(np.argmin([loss(t) for t in grid]))])


def document_frequencies(docs: DataFrame, bits: int) -> tuple[np.ndarray, int]:
    """In how many of all rows' texts each column occurs, and the number of rows; 2 ** bits sums reach the driver."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = _classes()
        size = 1 << bits
        total, rows = np.zeros(size, dtype=np.int64), 0
        for batch in batches:
            texts = [t or "" for t in batch.column(0).to_pylist()]
            rows += len(texts)
            for _, part in _chunks(texts):
                points, owner = _letters(part, table)
                columns, owners = (np.concatenate(x) for x in zip(*_columns(points, owner, bits), strict=True))
                seen = np.zeros(len(part) << bits, dtype=bool) if len(part) <= 256 else None
                if seen is not None:
                    seen[(owners.astype(np.int64) << bits) + columns] = True
                    total += seen.reshape(len(part), size).sum(axis=0)
                else:
                    total += np.bincount(np.unique((owners.astype(np.int64) << bits) + columns) & (size - 1), minlength=size)
        used = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(np.append(used, -1), pa.int64()), pa.array(np.append(total[used], rows), pa.int64())], ["c", "n"])

    sums = docs.select("text").mapInArrow(run, "c long, n long").groupBy("c").agg(F.sum("n").alias("n")).collect()
    frequencies, rows = np.zeros(1 << bits), 0
    for r in sums:
        if r["c"] < 0:
            rows = r["n"]
        else:
            frequencies[r["c"]] = r["n"]
    return frequencies, rows


def _vectors(docs: DataFrame, idf: np.ndarray, bits: int) -> DataFrame:
    """doc_id, h, lang, c, v: the sparse vectors of the sample, as arrays in bytes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = _classes()
        for batch in batches:
            ids, hashes, langs, texts = (batch.column(i).to_pylist() for i in range(4))
            made = [(ids[at], hashes[at], langs[at], c.astype(np.int32).tobytes(), v.astype(np.float32).tobytes()) for at, c, v in _sparse([t or "" for t in texts], table, idf, bits)]
            columns = list(zip(*made, strict=True)) if made else [[]] * 5
            kinds = (pa.int64(), pa.int64(), pa.string(), pa.binary(), pa.binary())
            yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(columns, kinds, strict=True)], ["doc_id", "h", "lang", "c", "v"])

    return docs.select("doc_id", "h", F.col("lang").cast("string").alias("lang"), "text").mapInArrow(run, "doc_id long, h long, lang string, c binary, v binary")


def train_language_model(labelled: DataFrame, how: FtrlSettings | None = None, sample_docs: int = SAMPLE_DOCS) -> LanguageModel:
    """Learn from (doc_id, text, lang), lang not null."""
    how = how or FtrlSettings()
    frequencies, rows = document_frequencies(labelled, how.bits)
    idf = np.log((1.0 + rows) / (1.0 + frequencies)) + 1.0
    hashed = labelled.withColumn("h", F.xxhash64("doc_id", "text")).withColumn("lang", F.col("lang").cast("string"))
    languages = sorted(r["lang"] for r in hashed.select("lang").distinct().collect())  # the classes of the model
    each = max(1, sample_docs // max(1, len(languages)))
    nth = F.row_number().over(Window.partitionBy("lang").orderBy("h"))
    last = hashed.select("lang", "h").withColumn("nth", nth).where(F.col("nth") <= each).groupBy("lang").agg(F.max("h").alias("last")).collect()
    bar = F.lit(None).cast("long")
    for r in last:
        bar = F.when(F.col("lang") == r["lang"], F.lit(r["last"])).otherwise(bar)
    chosen = hashed.where(F.col("h") <= bar).dropDuplicates(["lang", "h"])  # repeated rows count once
    taken = _vectors(chosen, idf, how.bits).collect() if last else []  # at most the sample, by the quotas
    taken.sort(key=lambda r: (r["h"], r["lang"]))
    place = {lang: i for i, lang in enumerate(languages)}
    rows_of = [(np.frombuffer(r["c"], np.int32), np.frombuffer(r["v"], np.float32).astype(float), place[r["lang"]]) for r in taken]
    learn, kept = [r for at, r in enumerate(rows_of) if at % 5], rows_of[::5]
    weights = _train(learn, max(1, len(languages)), how)
    return LanguageModel(languages, weights, idf, _temperature(kept, weights), how.bits)


def predict_languages(docs: DataFrame, model: LanguageModel) -> DataFrame:
    """doc_id, lang_pred, score of (doc_id, text)."""
    shared = docs.sparkSession.sparkContext.broadcast((model.languages, model.weights.astype(np.float32), model.idf, model.temperature, model.bits))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, table = LanguageModel(*shared.value), _classes()
        for batch in batches:
            labels, scores = own.predict(batch.column(1).to_pylist(), table)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(labels, pa.string()), pa.array(scores, pa.float64())], ["doc_id", "lang_pred", "score"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, lang_pred string, score double")


def identify_languages(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", held_out_fold: int = 2, folds: int = 4) -> DataFrame:
    """doc_id, held_out, lang_pred, score: learned from the documents outside one fold of the ids' checksums, predicted for all."""
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"), F.col(lang_col).alias("lang"))
    rows = rows.where("doc_id IS NOT NULL")
    fold = F.crc32(F.col("doc_id").cast("string").cast("binary")) % folds == held_out_fold
    model = train_language_model(rows.where(~fold & F.col("lang").isNotNull()))
    return predict_languages(rows, model).select("doc_id", fold.alias("held_out"), "lang_pred", "score")


def keep_identified(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", least: float = 0.3) -> DataFrame:
    """The documents whose language is told with at least that probability, with all their columns; the others go: texts
    without a letter, and texts on which the model is little better than a guess (of four languages that is 0.25).  Every row
    is judged by itself, so rows that repeat an id keep apart and a repeated row stays as often as it comes."""
    names = docs.columns
    keyed = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"), F.col(lang_col).alias("lang")).where("doc_id IS NOT NULL")
    model = train_language_model(keyed.where("lang IS NOT NULL"))
    shared = docs.sparkSession.sparkContext.broadcast((model.languages, model.weights.astype(np.float32), model.idf, model.temperature, model.bits))
    place = names.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, table = LanguageModel(*shared.value), _classes()
        for batch in batches:
            labels, scores = own.predict(batch.column(place).to_pylist(), table)
            yield batch.filter(pa.array([x != UNKNOWN and s >= least for x, s in zip(labels, scores, strict=True)]))

    return docs.mapInArrow(run, docs.schema)


__all__ = ["FtrlSettings", "LanguageModel", "identify_languages", "keep_identified", "predict_languages", "train_language_model"]
