"""What a packing task takes up at once is bounded in bytes, not in rows."""

import zlib

import pyarrow as pa

from rulescape.llm import packing


class Captured:
    """Stands for the documents: hands out what would run over their batches."""

    def select(self, *_):
        return self

    where = select

    def mapInArrow(self, run, _):
        return run


class Letters:
    """An id for each letter; notes how much it was given at once."""

    def __init__(self):
        self.most = self.rows = 0

    def of_all(self, texts):
        if len(texts) > 1:
            self.most = max(self.most, sum(len((t or "").encode()) for t in texts))
        self.rows = max(self.rows, len(texts))
        return [(t or "").encode("utf-32-le") for t in texts]


def test_tasks_take_up_few_bytes_at_once(spark, monkeypatch):
    ids = Letters()
    monkeypatch.setattr(packing, "_worker_ids", lambda _: ids)
    texts = [None, "", "é" * 700_000] + [chr(97 + i % 26) * 20_000 for i in range(400)] + ["x"] * 1500 + [None]
    batch = pa.RecordBatch.from_arrays([pa.array(range(len(texts)), pa.int64()), pa.array(texts)], ["doc_id", "text"])
    run = packing.tokenised_pieces(Captured(), "any", 2048, "doc_id", "text")
    rows = [row for out in run(iter([batch, batch.slice(5, 7), batch.slice(0, 0)])) for row in out.to_pylist()]
    assert ids.most <= 1 << 20 and ids.rows <= 512
    wanted = []
    for doc, text in [*enumerate(texts), *list(enumerate(texts))[5:12]]:
        whole = (text or "").encode("utf-32-le") + b"\0\0\0\0"
        for piece, at in enumerate(range(0, len(whole), 4 * 2048)):
            part = whole[at : at + 4 * 2048]
            wanted.append({"doc_id": doc, "piece": piece, "start": at // 4, "length": len(part) // 4, "ids_crc32": zlib.crc32(part)})
    assert rows == wanted
