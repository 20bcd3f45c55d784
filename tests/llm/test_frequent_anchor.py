"""F1, op7: phrases with one frequent anchor do not meet in one task, and a task's passes over parts of them change no result."""

import random
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pytest
from test_operators import brute_repeats, repeated_texts

from rulescape.llm import repeats, suffix_dedup
from rulescape.llm.repeats import Owners, _step1, _step2, _step3, _step4
from rulescape.llm.substring_dedup import WordPhrases
from rulescape.llm.suffix_dedup import BytePhrases

BATCH = pa.schema([("doc_id", pa.int64()), ("text", pa.string())])
STEP = pa.schema([("bucket", pa.int32()), ("kind", pa.int32()), ("doc_id", pa.int64()), ("text", pa.string()), ("blob", pa.binary())])


def dealt(batches, parts):
    """Rows of (kind, bucket, blob), by the task they go to."""
    out = defaultdict(list)
    for batch in batches:
        for row in batch.to_pylist():
            out[row["bucket"] % parts].append(row)
    return out


def finished(parser, parts, found, texts):
    """What step 3 gives for each owner's ranges, open halves and documents (id, text, ranges known)."""
    owners, out = Owners(parts), []
    mine = defaultdict(list)
    for doc, text, blob in texts:
        mine[int(owners(np.int64(doc)))].append({"bucket": int(owners(np.int64(doc))), "kind": 2, "doc_id": doc, "text": text, "blob": blob})
    for bucket, rows in mine.items():
        before = [{"bucket": bucket, "kind": r["kind"], "doc_id": None, "text": None, "blob": r["blob"]} for r in sorted(found[bucket], key=lambda r: r["kind"])]
        for batch in _step3(parser, parts)(iter([pa.RecordBatch.from_pylist(before + rows, schema=STEP)])):
            out += batch.to_pylist()
    return out


def without_spark(parser, rows, parts):
    owners = Owners(parts)
    batches = [pa.RecordBatch.from_pylist([{"doc_id": i, "text": t}], schema=BATCH) for i, t in rows]
    one = dealt((x for b in batches for x in _step1(parser, parts, owners, 0)(iter([b]))), parts)
    two = dealt((x for got in one.values() for x in _step2(parser, parts, owners, 0)(iter([pa.RecordBatch.from_pylist(got, schema=repeats._rows([]).schema)]))), parts)
    step = finished(parser, parts, two, [(i, t, None) for i, t in rows])
    contents = dealt([pa.RecordBatch.from_pylist([r], schema=repeats._DONE).select(["bucket", "blob"]) for r in step if r["kind"] == 2], parts)
    four = [x for got in contents.values() for x in _step4(parser, owners, 0)(iter([pa.RecordBatch.from_pylist([{"kind": 0, "blob": r["blob"]} for r in got], schema=pa.schema([("kind", pa.int32()), ("blob", pa.binary())]))]))]
    step += finished(parser, parts, dealt(four, parts), [(r["doc_id"], r["text"], r["blob"]) for r in step if r["kind"] == 1])
    return sorted((r["doc_id"], r["n_tokens"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in step if r["kind"] == 0)


def test_a_frequent_anchor_is_dealt_to_many_tasks():
    rng, parts, count = random.Random(5), 40, 3000
    parser = BytePhrases()
    grams = ["".join(rng.choice("abcdefghij") for _ in range(8)) for _ in range(20_000)]
    least = min(grams, key=lambda g: int(repeats.mix(np.frombuffer(g.encode(), dtype="<u8") * repeats.MIX1)[0]))
    rows = [(i, "".join(rng.choice("klmnopqrst") for _ in range(40)) + least + "".join(rng.choice("klmnopqrst") for _ in range(40))) for i in range(count)]
    windows = sum(int((p["n"] >= 30).sum()) for p in (parser.parsed([i], [t.encode()]) for i, t in rows))
    assert windows > 0.9 * count  # the text's phrase around the anchor
    batch = pa.RecordBatch.from_pylist([{"doc_id": i, "text": t} for i, t in rows], schema=BATCH)
    held = Counter()
    for got in _step1(parser, parts, Owners(parts), 0)(iter([batch])):
        for row in got.to_pylist():
            if row["kind"]:
                held[row["bucket"]] += int.from_bytes(row["blob"][:4], "little")
    assert len(held) == parts and max(held.values()) < 2 * sum(held.values()) / parts


@pytest.mark.parametrize("seed", [1, 2, 3])
def test_passes_change_nothing(monkeypatch, seed):
    monkeypatch.setattr(repeats, "MEET", 16)
    for module in (repeats, suffix_dedup):
        monkeypatch.setattr(module, "COMPARE", 16)
    monkeypatch.setattr(suffix_dedup, "CHUNK", 128)
    rows = repeated_texts(seed, ["a", "b", "é", "d"] if seed == 1 else [chr(97 + i) for i in range(26)], "")
    ids = random.Random(seed).sample(range(-50, 400), len(rows))
    rows = [(i, t) for i, (_, t) in zip(ids, rows, strict=True)]
    assert without_spark(BytePhrases(), rows, 3) == brute_repeats(rows, lambda t: [bytes([b]) for b in t.encode()], 50, b"".join)
    rows = [(i, " ".join(t or "")) for i, t in rows]
    assert without_spark(WordPhrases(), rows, 3) == brute_repeats(rows, lambda t: t.encode().split(), 13, b" ".join)
