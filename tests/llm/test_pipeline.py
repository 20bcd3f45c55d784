"""The pipeline: its stages, what each keeps, and planted cases."""

import random

import numpy as np
from pyspark.sql import functions as F

import corpus_pipeline


def test_stages_and_planted_cases(spark, sf, tmp_path):
    rng = random.Random(11)
    table = spark.read.parquet(f"{sf}/documents.parquet")
    rows = table.where("length(text) > 800 AND lang = 'en'").orderBy("doc_id").limit(12).collect()
    planted = []
    for i, r in enumerate(rows):
        words = r["text"].split(" ")
        words[rng.randrange(len(words))] = "changedword"
        planted.append((10_000 + i, r["text"].upper() if i % 2 else " ".join(words), r["lang"], r["source"], r["n_chars"]))
    planted += [(20_000, None, "en", "src0", 0), (20_001, "12345 !!", "en", "src0", 8)]
    docs = table.unionByName(spark.createDataFrame(planted, table.schema))
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    docs = spark.read.parquet(str(tmp_path / "documents.parquet"))
    names = [name for name, _ in corpus_pipeline.STAGES]
    assert names == ["language ID", "exact dedup", "SimHash near-dedup", "mixing sources to target weights", "best-fit packing"]
    seen = []
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        after = stage(spark, docs, str(tmp_path))
        if k < 4:
            assert after.columns == docs.columns
        after.write.parquet(str(tmp_path / f"stage{k}"))
        docs = spark.read.parquet(str(tmp_path / f"stage{k}"))
        seen.append({r[0] for r in docs.select("doc_id").collect()})
    everything = {r[0] for r in table.select("doc_id").collect()} | {p[0] for p in planted}
    assert everything - seen[0] >= {20_000, 20_001} and len(everything - seen[0]) < 12
    for i, r in enumerate(rows):
        assert len({10_000 + i, r["doc_id"]} & seen[2]) <= 1
    texts = {}
    for r in table.select("doc_id", "text").collect():
        texts.setdefault((r["text"] or "").encode().lower(), []).append(r["doc_id"])
    for same in texts.values():
        assert len(set(same) & seen[1]) <= 1
    packed = docs.groupBy("sequence_id").agg(F.sum("length").alias("n")).toPandas()
    assert packed["n"].max() <= 2048 and len(packed) <= int(np.ceil(packed["n"].sum() / 2048)) + 2
    assert len(seen[3]) > 0.3 * len(seen[2])


def test_pipeline_of_no_rows(spark, sf, tmp_path):
    spark.read.parquet(f"{sf}/documents.parquet").limit(0).write.parquet(str(tmp_path / "documents.parquet"))
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0
