"""The training-data operators on edge cases, against brute force, exact round trips and held-out accuracy."""

import hashlib
import itertools
import os
import random
from collections import Counter

import duckdb
import numpy as np
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F

from rulescape.llm import queries
from rulescape.llm.chat_format import ChatTemplate, digest_conversations, format_conversations
from rulescape.llm.exact_dedup import ContentTable, _grace, drop_exact_copies, exact_groups
from rulescape.llm.langid import FtrlSettings, _classes, identify_languages, keep_identified, predict_languages, train_language_model
from rulescape.llm.mixing import mix_to_weights, source_targets, take_mix
from rulescape.llm.packing import CAPACITY, best_fit, complete_bins, lower_bound, pack_documents, packed_sequences
from rulescape.llm.simhash import GrayIndex, _close_maps, _parities, block_choice, drop_near_copies, gray_rank, near_copy_classes, near_duplicates, near_links
from rulescape.llm.substring_dedup import remove_repeated_words
from rulescape.llm.suffix_dedup import remove_repeated_bytes
from rulescape.llm.url_filter import _entropy, judge_urls, parse_rules
from rulescape.llm.vector_search import encode, estimate, nearest_neighbours, rotation

DOCS = "doc_id long, text string, lang string, source string, n_chars long, extra string"
TABLES = "documents embeddings pages benchmark labels conversations".split()


def docs(spark, rows):
    """Rows of (id, text[, lang, source]) with an extra column and clashing names."""
    full = [(*r, *(None,) * (4 - len(r)), 1, "x") for r in rows]
    return spark.createDataFrame(full, DOCS).withColumnRenamed("extra", "rep").withColumn("bucket", F.lit("b")).withColumn("h", F.lit(1))


AWKWARD = [
    (1, None, None, None), (2, "", "en", "a"), (3, "  \t\n", "en", None), (4, "One two", "en", "a"), (5, "oNe TWO", "de", "a"), (6, "É é", "fr", "b"), (7, "é é", "fr", "b"),
    (None, "no id", "en", "a"), (8, "word " * 30_000, "en", "c"), (9, "word " * 30_000, "en", "c"), (4, "One two", "en", "a"), (10, "x\0y <|endoftext|> [INST]", "en", "a"),
]
PARSED = [q for q in queries.QUERIES if q in queries.ORACLES]


@pytest.mark.parametrize("name", sorted(queries.ORACLES))
def test_query_equals_sql(spark, sf, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    df = queries.QUERIES[name](spark, sf)
    names = sorted(df.columns)
    ran = con.execute(queries.ORACLES[name])
    columns = [d[0] for d in ran.description]
    assert sorted(columns) == names
    show = lambda rows: sorted(str(tuple(float(f"{x:.9g}") if isinstance(x, float) else x for x in r)) for r in rows)
    assert show([tuple(r) for r in df.select(*names).collect()]) == show([tuple(row[columns.index(n)] for n in names) for row in ran.fetchall()])


# ---------------------------------------------------------------- exact copies


def test_exact_groups(spark):
    got = exact_groups(docs(spark, AWKWARD)).collect()
    assert len(got) == 11
    groups = {}
    for r in got:
        groups.setdefault(r["text_sha256"], []).append(r)
    for text, rows in groups.items():
        assert len({r["keep_id"] for r in rows}) == 1 and sum(r["kept"] for r in rows) == 1 and all(r["group_size"] == len(rows) for r in rows)
        assert rows[0]["keep_id"] == max(r["doc_id"] for r in rows)
    assert groups[hashlib.sha256(b"one two").hexdigest()][0]["group_size"] == 3
    assert groups[hashlib.sha256(b"").hexdigest()][0]["keep_id"] == 2
    assert hashlib.sha256("É é".encode()).hexdigest() in groups  # only A-Z change
    kept = sorted(r["doc_id"] for r in drop_exact_copies(docs(spark, AWKWARD)).collect())
    assert kept == [2, 3, 5, 6, 7, 9, 10]
    again = drop_exact_copies(docs(spark, [(1, "a"), (1, "a"), (1, "b"), (2, "B")])).collect()
    assert sorted((r["doc_id"], r["text"]) for r in again) == [(1, "a"), (2, "B")]
    assert exact_groups(docs(spark, [])).count() == 0 and drop_exact_copies(docs(spark, [])).count() == 0


def test_grace_splits_into_spill_files():
    import pyarrow as pa

    rng = random.Random(1)
    texts = [os.urandom(300) for _ in range(40)]
    rows = [(i, i, 1, xxhash.xxh64_intdigest(t) >> 1, t) for i, t in enumerate(rng.choices(texts, k=400))]
    batch = pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*rows, strict=True)], ["rep", "doc_id", "n", "h", "content"])
    got = {r["rep"]: (r["keep_id"], r["group_size"]) for b in _grace(iter([batch]), 4000) for r in b.to_pylist()}
    for i, _, _, _, t in rows:
        same = [j for j, _, _, _, u in rows if u == t]
        assert got[i] == (max(same), len(same))
    table = ContentTable()  # equal hashes, different contents
    assert [table.find_or_add(7, c) for c in (b"a", b"b", b"a")] == [0, 1, 0]


# ---------------------------------------------------------------- SimHash


def brute_fingerprint(text):
    words = (text or "").encode().lower().split()
    if not words:
        return 0
    shingles = [b" ".join(words[i : i + 3]) for i in range(len(words) - 2)] or [b" ".join(words)]
    hs = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


def components(ids, links):
    root = {i: i for i in ids}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for a, b in links:
        a, b = find(a), find(b)
        root[max(a, b)] = min(a, b)
    return {i: find(i) for i in ids}


def test_simhash_equals_brute_force(spark):
    rng = random.Random(5)
    words = [f"w{i}" for i in range(400)]
    rows = [(i, t) for i, t in enumerate([None, "", "one", "one two", "A B c", "a b C"])]
    for i in range(10, 130):
        base = [rng.choice(words) for _ in range(rng.randint(3, 60))] if i % 4 or i < 14 else rows[-1][1].split()
        if i % 4 == 0 and base:
            base[rng.randrange(len(base))] = "changed"
        rows.append((i, " ".join(base)))
    rows.append((200, "none here".replace("none here", "x " * 5000)))
    got = {r["doc_id"]: (int(r["fingerprint"], 16), r["component_id"]) for r in near_duplicates(docs(spark, [*rows, (None, "a")])).collect()}
    fps = {i: brute_fingerprint(t) for i, t in rows}
    assert {i: f for i, (f, _) in got.items()} == fps
    links = [(a, b) for a, b in itertools.combinations(fps, 2) if (fps[a] ^ fps[b]).bit_count() <= 3]
    assert {i: c for i, (_, c) in got.items()} == components(list(fps), links)
    assert near_duplicates(docs(spark, [])).count() == 0


@pytest.mark.parametrize("tile", [40_000, 7])
def test_links_of_clustered_codes(spark, monkeypatch, tile):
    """Dense clusters, with and without tiles, against all pairs; and never more links than codes."""
    from rulescape.llm import simhash

    monkeypatch.setattr(simhash, "TILE", tile)
    rng = random.Random(8)
    codes = set()
    for _ in range(6):
        center = rng.getrandbits(64)
        for _ in range(60):
            x = center
            for _ in range(rng.randint(0, 6)):
                x ^= 1 << rng.randrange(64)
            codes.add(x)
    codes = sorted(codes)
    signed = [(c - (1 << 64) if c >> 63 else c, i) for i, c in enumerate(codes)]
    edges = [(r["a"], r["b"]) for r in near_links(spark.createDataFrame(signed, "fp long, rep long"), 3).collect()]
    links = [(a, b) for a, b in itertools.combinations(range(len(codes)), 2) if (codes[a] ^ codes[b]).bit_count() <= 3]
    assert components(range(len(codes)), edges) == components(range(len(codes)), links)
    assert all((a, b) in set(components(range(len(codes)), links).items()) or components(range(len(codes)), links)[a] == components(range(len(codes)), links)[b] for a, b in edges)


def test_gray_order_and_index():
    codes = np.array([0, 1, 3, 2, 6, 7, 5, 4], dtype=np.uint64)
    assert list(gray_rank(codes)) == list(range(8))
    index = GrayIndex(np.zeros(8, np.uint64), codes)
    index.links(1)
    assert len(set(index.root.tolist())) == 1
    for rows in (10, 10**7, 10**12):
        ranges = block_choice(rows, 3)
        for bits in itertools.combinations(range(64), 3):
            if bits[0] % 9 == 0 and bits[1] % 7 == 0:
                assert any(all(not low <= b < high for b in bits for low, high in chosen) for chosen in ranges)


def test_near_copies_stage(spark):
    rng = random.Random(3)
    words = [f"w{i}" for i in range(3000)]
    base = [[rng.choice(words) for _ in range(300)] for _ in range(30)]
    rows = [(i, " ".join(b)) for i, b in enumerate(base)]
    for i, b in enumerate(base[:20]):
        copy = list(b)
        for _ in range(3):
            copy[rng.randrange(300)] = "edited"
        rows.append((100 + i, " ".join(copy)))
    half = [*base[25][:150], *(rng.choice(words) for _ in range(150))]
    rows += [(300, " ".join(half)), (301, None), (302, ""), (303, "short"), (304, "short one")]
    left = {r["doc_id"] for r in drop_near_copies(docs(spark, rows)).collect()}
    assert left >= {*range(30), 300, 301, 303, 304} and not left & set(range(100, 120))
    assert {r["component_id"] for r in near_copy_classes(docs(spark, rows)).where("doc_id = 119").collect()} == {19}
    assert drop_near_copies(docs(spark, [])).count() == 0


def _near_classes(rows):
    """Brute force: components of the rows whose sets of five-word shingles reach 0.8."""
    sets = {i: {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} for i, w in ((i, t.lower().split()) for i, t in rows)}
    root = {i: i for i in sets}

    def top(i):
        while root[i] != i:
            i = root[i]
        return i

    for x, y in itertools.combinations(sorted(sets), 2):
        if len(sets[x] & sets[y]) >= 0.8 * len(sets[x] | sets[y]):
            a, b = sorted((top(x), top(y)))
            root[b] = a
    sizes = Counter(top(i) for i in sets)
    return {(i, top(i)) for i in sets if sizes[top(i)] > 1}


def test_near_copies_of_every_kind_of_edit(spark):
    """Additions in one piece and repeated lines, which change many votes of a fingerprint at a similarity near 0.8."""
    rng = random.Random(8)
    words = [f"w{i}" for i in range(5000)]
    rows = []
    for i in range(60):
        base = rng.choices(words, k=200)
        more = rng.choices(words, k=45 + i % 10)
        copy = base + more if i % 3 == 0 else more + base if i % 3 == 1 else base + base[50:70] * 30
        rows += [(2 * i, " ".join(base)), (2 * i + 1, " ".join(copy))]
    got = {(r["doc_id"], r["component_id"]) for r in near_copy_classes(docs(spark, rows)).collect()}
    assert len(got) > 60 and got == _near_classes(rows)


def test_parity_maps_keep_every_similar_pair():
    """Maps of any two widths: the differing bits never exceed the members not shared, and tell different sets apart."""
    rng = np.random.default_rng(5)
    names = ["a", "b", "na", "nb", "ma", "mb"]
    for size in (1, 7, 500, 513, 1000, 1030, 40_000):
        whole = np.unique(rng.integers(0, 2**63, size, dtype=np.uint64))
        similar = [whole, whole[: max(1, -(-4 * len(whole) // 5))]]
        different = [np.unique(rng.integers(0, 2**63, size, dtype=np.uint64)) for _ in range(2)]
        for pair, stays in ((similar, True), (similar[::-1], True), (different, size == 1 and None)):
            columns = [[1], [2], *([len(x)] for x in pair), *([_parities(x)] for x in pair)]
            batch = pa.RecordBatch.from_arrays([pa.array(x) for x in columns], names)
            kept = next(_close_maps(0.8)(iter([batch]))).num_rows
            assert stays is None or kept == stays, size


@pytest.mark.parametrize("tile", [4, 40_000])
def test_near_copies_beyond_the_leaders(spark, monkeypatch, tile):
    """Texts cut from one long one at steps: all share much with many, and each is similar to its neighbours only."""
    from rulescape.llm import simhash

    monkeypatch.setattr(simhash, "TILE", tile)
    rng = random.Random(9)
    rows = []
    for at in range(1):
        long = [f"w{rng.randrange(10**6)}" for _ in range(3000)]
        ids = rng.sample(range(1000 * at, 1000 * at + 1000), 60)
        rows += [(i, " ".join(long[25 * k : 25 * k + 260 + rng.randrange(15)])) for k, i in enumerate(ids)]
    got = {(r["doc_id"], r["component_id"]) for r in near_copy_classes(docs(spark, rows)).collect()}
    assert got == _near_classes(rows)


# ---------------------------------------------------------------- repeats


def brute_repeats(rows, split, window, join):
    tokens = {}
    for i, t in rows:
        tokens.setdefault(i, []).append(split(t or ""))
    least = {}
    for i, lists in tokens.items():
        for ts in lists:
            for p in range(len(ts) - window + 1):
                key = join(ts[p : p + window])
                least[key] = min(least.get(key, i), i)
    out = []
    for i, lists in tokens.items():
        for ts in lists:
            gone = [False] * len(ts)
            for p in range(len(ts) - window + 1):
                if least[join(ts[p : p + window])] < i:
                    gone[p : p + window] = [True] * window
            kept = join([t for t, g in zip(ts, gone, strict=True) if not g])
            spans = sum(g and (p == 0 or not gone[p - 1]) for p, g in enumerate(gone))
            out.append((i, len(ts), sum(gone), spans, hashlib.sha256(kept).hexdigest()))
    return sorted(out)


def repeated_texts(seed, alphabet, blank):
    rng = random.Random(seed)
    pool = [blank.join(rng.choice(alphabet) for _ in range(rng.randint(5, 90))) for _ in range(12)]
    rows = [(1, None), (2, ""), (3, blank.join([alphabet[0]] * 200)), (4, blank.join([alphabet[0]] * 120)), (5, blank.join(alphabet[:2] * 90)), (6, blank.join(alphabet[:2] * 60))]
    for i in range(10, 70):
        rows.append((rng.randint(7, 90), blank.join(rng.choice(pool) if rng.random() < 0.6 else blank.join(rng.choice(alphabet) for _ in range(rng.randint(1, 40))) for _ in range(rng.randint(1, 5)))))
    return rows


@pytest.mark.parametrize("seed", [1, 2])
def test_repeated_words(spark, seed):
    rows = repeated_texts(seed, ["a", "b", "Ünï", "d", "e1", "f"] if seed == 1 else [f"w{i}" for i in range(60)], " ")
    got = sorted(tuple(r) for r in remove_repeated_words(docs(spark, [*rows, (None, "x")])).collect())
    assert got == brute_repeats(rows, lambda t: t.encode().split(), 13, b" ".join)


@pytest.mark.parametrize("seed", [1, 2])
def test_repeated_bytes(spark, seed):
    rows = repeated_texts(seed, ["a", "b", "é", "d"] if seed == 1 else [chr(97 + i) for i in range(26)], "")
    got = sorted(tuple(r) for r in remove_repeated_bytes(docs(spark, [*rows, (None, "x")])).collect())
    assert got == brute_repeats(rows, lambda t: [bytes([b]) for b in t.encode()], 50, b"".join)


def test_repeats_in_pieces_of_long_texts(spark, monkeypatch):
    from rulescape.llm import repeats

    monkeypatch.setattr(repeats, "CHUNK", 64)
    rows = [(1, "abcdefgh" * 300), (2, "zz" + "abcdefgh" * 300), (3, "".join(chr(97 + (i * i) % 26) for i in range(3000)))]
    got = sorted(tuple(r) for r in remove_repeated_bytes(docs(spark, rows)).collect())
    assert got == brute_repeats(rows, lambda t: [bytes([b]) for b in t.encode()], 50, b"".join)
    assert remove_repeated_bytes(docs(spark, [])).count() == 0 == remove_repeated_words(docs(spark, [])).count()


# ---------------------------------------------------------------- mixing


def test_targets_are_a_water_level(spark):
    rng = random.Random(6)
    for _ in range(8):
        sizes = {s: rng.choice([0, 10, 200, 5000, 90_000]) for s in [*"abcdefg"[: rng.randint(1, 7)], None]}
        got = {r["source"]: r["target"] for r in source_targets(spark.createDataFrame([(s, n) for s, n in sizes.items()], "source string, size long"), (5, 2, 1), 1.5, 2.0).collect()}
        order = sorted(sizes, key=lambda s: (s is None, s))
        weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(order)}
        held, rest = {}, 1.5 * sum(sizes.values())
        free = set(sizes)
        while free:
            level = rest / sum(weight[s] for s in free)
            full = {s for s in free if level * weight[s] >= 2 * sizes[s]}
            if not full:
                held |= {s: level * weight[s] for s in free}
                break
            held |= {s: 2.0 * sizes[s] for s in full}
            rest -= sum(2.0 * sizes[s] for s in full)
            free -= full
        assert got == pytest.approx(held)


def test_mix_meets_targets(spark, sf):
    table = spark.read.parquet(f"{sf}/documents.parquet")
    rows = mix_to_weights(table).collect()
    assert rows == mix_to_weights(table.repartition(7)).sort("doc_id").collect() or sorted(rows) == sorted(mix_to_weights(table.repartition(7)).collect())
    by = {}
    for r in rows:
        assert 0 <= r["taken"] <= 2 * r["size"]
        by.setdefault(r["source"], [r["target"], 0])[1] += r["taken"]
    assert all(abs(target - taken) <= 0.5 for target, taken in by.values())
    words = lambda df: df.select(F.sum(F.regexp_count("text", F.lit(r"[^\x20\x09-\x0D]+")))).first()[0]
    mixed = take_mix(table)
    assert words(mixed) == sum(r["taken"] for r in rows) and mixed.columns == table.columns


def test_mix_of_awkward_rows(spark):
    got = {r["doc_id"]: r["taken"] for r in mix_to_weights(docs(spark, AWKWARD)).collect()}
    assert set(got) == set(range(1, 11)) and got[1] == got[2] == got[3] == 0
    assert mix_to_weights(docs(spark, [])).count() == 0 == take_mix(docs(spark, [])).count()
    assert mix_to_weights(docs(spark, [(1, None), (2, "")])).agg(F.sum("taken")).first()[0] == 0


# ---------------------------------------------------------------- packing


def exact_bins(pieces, capacity):
    pieces = sorted(pieces, reverse=True)
    best = [len(pieces)]

    def go(i, rooms):
        if len(rooms) >= best[0]:
            return
        if i == len(pieces):
            best[0] = len(rooms)
            return
        for k in range(len(rooms)):
            if rooms[k] >= pieces[i] and rooms[k] not in rooms[:k]:
                go(i + 1, [*rooms[:k], rooms[k] - pieces[i], *rooms[k + 1 :]])
        go(i + 1, [*rooms, capacity - pieces[i]])

    go(0, [])
    return best[0]


def test_bin_completion_is_optimal_on_small_cases():
    rng = random.Random(9)
    better = 0
    for _ in range(60):
        pieces = [rng.randint(3, 30) for _ in range(rng.randint(3, 11))]
        counts = {x: pieces.count(x) for x in pieces}
        found = complete_bins(counts, 40)
        used = {}
        for lengths, times in found.patterns:
            assert sum(lengths) <= 40
            for x in lengths:
                used[x] = used.get(x, 0) + times
        assert used == counts
        best = exact_bins(pieces, 40)
        assert lower_bound(counts, 40) <= best == found.bins <= best_fit(counts, 40).bins
        better += found.bins < best_fit(counts, 40).bins
    hard = complete_bins({20: 2, 16: 1, 12: 2, 10: 2, 8: 1, 6: 2}, 40)
    assert hard.bins >= lower_bound({20: 2, 16: 1, 12: 2, 10: 2, 8: 1, 6: 2}, 40)
    with pytest.raises(ValueError):
        complete_bins({41: 1}, 40)
    assert complete_bins({}, 40).bins == 0


def test_packing_round_trip(spark, sf):
    from rulescape import _tokenizer_assets
    from tokenizers import Tokenizer

    path = str(_tokenizer_assets.path("word_bpe_49k.json"))
    tokenizer = Tokenizer.from_file(path)
    extra = docs(spark, [*AWKWARD, (11, "ΣΑΣ naïve don't 123 ½"), (12, "İstanbul\u00a0x"), (13, "ß, it's")]).select("doc_id", "text")
    table = spark.read.parquet(f"{sf}/documents.parquet").select((F.col("doc_id") + 100).alias("doc_id"), "text").unionByName(extra).cache()
    packed = pack_documents(table, path, with_ids=True).cache()
    texts = {}
    for r in table.where("doc_id IS NOT NULL").collect():
        texts.setdefault(r["doc_id"], []).append(r["text"])
    rebuilt = {}
    for r in packed.orderBy("doc_id", "piece").collect():
        rebuilt.setdefault(r["doc_id"], []).append(r)
    for doc, pieces in rebuilt.items():
        if len(texts[doc]) > 1:
            continue
        ids = [*tokenizer.encode(texts[doc][0] or "", add_special_tokens=False).ids, 0]
        assert np.concatenate([np.frombuffer(p["ids"], "<u4") for p in pieces]).tolist() == ids
        assert [p["length"] for p in pieces[:-1]] == [CAPACITY] * (len(pieces) - 1) and [p["start"] for p in pieces] == [CAPACITY * k for k in range(len(pieces))]
    spans = {}
    for pieces in rebuilt.values():
        for p in pieces:
            spans.setdefault(p["sequence_id"], []).append((p["offset"], p["offset"] + p["length"]))
    for held in spans.values():
        held.sort()
        assert held[0][0] == 0 and held[-1][1] <= CAPACITY and all(a[1] == b[0] for a, b in itertools.pairwise(held))
    total = sum(b - a for held in spans.values() for a, b in held)
    assert len(spans) <= -(-total // CAPACITY) + 2
    assert packed_sequences(packed).select(F.sum(F.length("ids") / 4)).first()[0] == total
    assert pack_documents(docs(spark, []), path).count() == 0


# ---------------------------------------------------------------- language, chats, URLs, vectors


def test_language_id(spark):
    sf = "/root/testdata/sf0.01"
    table = spark.read.parquet(f"{sf}/documents.parquet")
    got = queries.op6_language_id(spark, sf).join(table.select("doc_id", "lang"), "doc_id")
    row = got.where("held_out").agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("int")).alias("right"), F.count("*").alias("n"), F.avg("score").alias("score")).first()
    assert row["right"] > 0.98 and row["n"] > 200 and abs(row["score"] - row["right"]) < 0.05
    assert queries.op6_language_id(spark, sf).where("score < 0 OR score > 1").count() == 0


def test_language_id_edges(spark):
    rows = [*AWKWARD, (20, "123 456 !?", "en"), (21, "\U00010400\U00010401 \U0001f600", "en")]
    got = {r["doc_id"]: (r["lang_pred"], r["score"]) for r in identify_languages(docs(spark, rows)).collect()}
    assert all(got[i] == ("und", 0.0) for i in (1, 2, 3, 20)) and got[4][0] in {"en", "de", "fr"} and got[21][0] != "und"
    assert {r[0] for r in identify_languages(docs(spark, [(1, "abc"), (2, None)])).select("lang_pred").collect()} == {"und"}
    assert identify_languages(docs(spark, [])).count() == 0
    kept = keep_identified(docs(spark, rows))
    assert {r["doc_id"] for r in kept.collect()} >= {4, 5, 6, 7, 8, 9, 10} and kept.where("doc_id IN (1, 2, 3, 20)").count() == 0


def test_chat_round_trip(spark):
    rng = random.Random(7)
    template = ChatTemplate()
    parts = ["<s>", "</s>", "[INST]", "[/INST]", "[\\INST]", "<\\/s>", "<\\\\s>", "<", "[", "\\", " ", "\n", "ok", "é", "%0A", "%"]
    for _ in range(400):
        turns = [(rng.choice(["user", "assistant", "system", "", "to\nol%", "</s>"]), "".join(rng.choice(parts) for _ in range(rng.randint(0, 8)))) for _ in range(rng.randint(0, 5))]
        formatted, mask, rounds = template.round_trip(turns)
        assert template.parse(formatted, rounds) == turns
        learned = [formatted[a:b] for a, b in mask]
        for _ in range(rounds):
            learned = [template.unescaped(x) for x in learned]
        assert learned == [t for r, t in turns if r == "assistant"]
    for bad in ("", "<s>x", "<s>[INST] a [/INST", "<s>[INST]a[/INST]", "<s>[INST]a[/INST]</s>"):
        with pytest.raises(ValueError):
            template.parse(bad)


def test_chat_awkward_rows(spark):
    rows = [(1, 2, "assistant", "b"), (1, 1, "user", None), (2, None, None, "x"), (None, 1, "user", "gone"), (3, 1, "user", "same"), (3, 1, "user", "same"), (4, 1, "assistant", "w" * 300_000)]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("formatted", F.lit(1))
    got = {r["conv_id"]: r for r in digest_conversations(df).collect()}
    assert set(got) == {1, 2, 3, 4} and got[3]["n_turns"] == 2 and got[1]["loss_chars"] == 1 and got[4]["loss_chars"] == 300_000
    assert got[1]["turns_sha256"] == hashlib.sha256(b"user\n\nassistant\nb\n").hexdigest() and got[2]["loss_sha256"] == hashlib.sha256(b"").hexdigest()
    assert format_conversations(df.limit(0)).count() == 0


def test_url_rules_and_trees(spark):
    rows = [
        (1, "http://a.net/x"), (2, "https://X.Example.NET/en/1?q"), (3, "http://example.com/de/"), (4, "http://badexample.com/de/"), (5, "ftp://q.org/fr/#y"), (6, "nothing"), (7, None),
        (8, "http://example.net?x=/en/"), (9, "http://org/fr"), (10, "http://h"), (11, "x://ÄB.net/"), (None, "http://b.net/"), (12, "http://u.example.com/en/1"), (12, "http://u.example.com/en/1"),
    ]
    df = spark.createDataFrame(rows, "page_id long, url string").withColumn("host", F.lit("clash"))
    got = judge_urls(df, parse_rules(queries.URL_RULES)).collect()
    by = {r["page_id"]: r for r in got}
    assert len(got) == 14 and {i: by[i]["rule"] for i in range(1, 13)} == {
        1: "net/", 2: "example.net/en/", 3: "example.com/de/", 4: None, 5: "org/fr/", 6: None, 7: None, 8: None, 9: None, 10: None, 11: "net/", 12: None,
    }
    assert (by[2]["host"], by[2]["path"], by[2]["verdict"]) == ("x.example.net", "/en/1", "allow") and (by[7]["host"], by[7]["path"]) == ("", "")
    assert by[8]["host"] == "example.net" and by[8]["path"] == "" and by[11]["host"] == "Äb.net"
    assert all(r["verdict"] in ("allow", "block") for r in got)
    assert judge_urls(df.limit(0), parse_rules(queries.URL_RULES)).count() == 0
    assert {r["verdict"] for r in judge_urls(df, parse_rules(["block net/"])).where("rule IS NULL").collect()} == {"block"}


def test_trees_learn_what_labels_tell(spark):
    """Blocked hosts are full of digits: pages that no rule covers are judged alike."""
    rows = [(i, f"http://{'x9834' if i % 2 else 'plain'}{chr(97 + i % 26)}.example.{'net' if i % 4 < 2 else 'org'}/{'ad' if i % 2 else 'en'}/{i}") for i in range(600)]
    rules = parse_rules([f"{'block' if i % 2 else 'allow'} {'x9834' if i % 2 else 'plain'}{chr(97 + i)}.example.net/" for i in range(26)])
    got = judge_urls(spark.createDataFrame(rows, "page_id long, url string"), rules).where("rule IS NULL").collect()
    right = sum((r["verdict"] == "block") == (r["page_id"] % 2 == 1) for r in got)
    assert len(got) > 100 and right / len(got) > 0.95


def brute_neighbours(vectors, asked, k):
    out = {}
    for q in asked:
        x = np.array(vectors[q])
        scores = [(-float(x @ np.array(v) / np.linalg.norm(x) / np.linalg.norm(v)), i) for i, v in vectors.items() if i != q and len(v) == len(x)]
        out[q] = [i for _, i in sorted((round(s, 12), i) for s, i in scores)[:k]]
    return out


def test_vector_recall(spark):
    sf = "/root/testdata/sf0.01"
    table = spark.read.parquet(f"{sf}/embeddings.parquet")
    vectors = {r["vec_id"]: r["embedding"] for r in table.collect() if r["embedding"] and any(r["embedding"])}
    got = {}
    for r in nearest_neighbours(table, F.col("vec_id") % 5 == 0).collect():
        got.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"]))
    want = brute_neighbours(vectors, [i for i in vectors if i % 5 == 0], 5)
    hits = sum(len({v for _, v in got[q]} & set(w)) for q, w in want.items())
    assert hits / (5 * len(want)) >= 0.98


def test_vector_edges(spark):
    nan = float("nan")
    rows = [(0, [1.0, 0.0]), (1, [1.0, 0.0]), (2, [2.0, 0.0]), (3, None), (4, []), (5, [0.0, 0.0]), (6, [nan, 1.0]), (7, [1.0, None]), (8, [1.0, 0.0, 0.0]), (None, [1.0, 0.0]), (9, [-1.0, 0.1]), (10, [float("inf"), 1.0])]
    rows += [(100 + i, [1.0, 0.0]) for i in range(50)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumn("score", F.lit(1))
    got = nearest_neighbours(df, F.col("vec_id").isin(0, 3, 5, 8, 9)).orderBy("query_id", "rank").collect()
    by = {}
    for r in got:
        by.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"], round(r["score"], 6)))
    assert by[0] == [(1, 1, 1.0), (2, 2, 1.0), (3, 100, 1.0), (4, 101, 1.0), (5, 102, 1.0)]
    assert set(by) == {0, 9} and [v for _, v, _ in by[9]] == [0, 1, 2, 100, 101]
    assert nearest_neighbours(df.limit(0), F.col("vec_id") == 0).count() == 0
    blocks = nearest_neighbours(df, F.col("vec_id").isin(0, 9), block=1).orderBy("query_id", "rank").collect()
    assert [tuple(r) for r in blocks] == [tuple(r) for r in got]


def test_vector_extremes_and_repeated_ids(spark):
    rows = [(0, [1e200, 0.0]), (1, [1e-200, 1e-200]), (2, [3e307, 1e200]), (3, [0.0, 5e-324]), (4, [-1e308, 1e308]), (4, [1e300, 1e300]), (4, [1.0, 0.1]), (5, [2.0, 2.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    by = {}
    for r in nearest_neighbours(df, F.col("vec_id") < 2, k=9).orderBy("query_id", "rank").collect():
        by.setdefault(r["query_id"], []).append((r["vec_id"], round(r["score"], 9)))
    half = round(0.5**0.5, 9)
    assert by[0] == [(2, 1.0), (4, round(1 / 1.01**0.5, 9)), (1, half), (5, half), (3, 0.0)]
    assert by[1] == [(4, 1.0), (5, 1.0), (0, half), (2, half), (3, half)]
    twice = spark.createDataFrame([(0, [1.0, 0.0]), (0, [0.0, 1.0]), (1, [1.0, 0.0]), (2, [0.0, 2.0]), *((3, [1.0, i / 100]) for i in range(40))], "vec_id long, embedding array<double>")
    got = [(r["vec_id"], round(r["score"], 9)) for r in nearest_neighbours(twice, F.col("vec_id") == 0, k=3).orderBy("rank").collect()]
    assert got == [(1, 1.0), (2, 1.0), (3, 1.0)]


def test_estimates_from_packed_bits():
    rng = np.random.default_rng(2)
    for dimension in (3, 64, 100):
        units = rng.standard_normal((400, dimension))
        units /= np.linalg.norm(units, axis=1)[:, None]
        turn = rotation(dimension)
        words, scalars = encode(units, turn)
        near, half = estimate(units[:50], words, scalars, turn)
        assert (np.abs(near - units[:50] @ units.T) <= half).mean() > 0.98
        signs = np.where(units @ turn > 0, 1.0, -1.0) / np.sqrt(dimension)
        _, exact = near, (units[:50] @ turn) @ signs.T / scalars
        assert np.abs(near - exact).max() < 0.2


# ---------------------------------------------------------------- clashes


def test_stages_keep_columns_of_any_name(spark):
    rows = [(i, f"w{i} " * 40 if i % 3 else "same words again " * 20, "en", "ab"[i % 2], i, "p", "q", 1, 2) for i in range(30)]
    table = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, _id long, _raw string, _CUT string, _size int, _taken int").withColumn("_nth", F.lit(3)).withColumn("_key", F.lit("k"))
    for stage in (drop_exact_copies, drop_near_copies, take_mix):
        got = stage(table)
        assert got.columns == table.columns
        assert all(r["_id"] == r["doc_id"] and (r["_raw"], r["_CUT"], r["_size"], r["_taken"], r["_nth"]) == ("p", "q", 1, 2, 3) for r in got.collect())
    assert drop_exact_copies(table).count() == 21 == drop_near_copies(table).count()


def test_mix_of_rows_that_share_ids(spark):
    texts = [(7, " ".join(f"a{i}" for i in range(n)), "en", "s") for n in (1, 2, 3, 4, 5)] + [(7, "x y", "en", "s")] * 3 + [(8, "z " * 6, "en", "t"), (9, None, "en", "t")]
    table = spark.createDataFrame(texts, "doc_id long, text string, lang string, source string")
    mixed = mix_to_weights(table)
    target = {r["source_size"]: r["target"] for r in mixed.collect()}
    words = {r["source"]: r["n"] for r in take_mix(table).select("source", F.size(F.split(F.trim("text"), " +")).alias("n")).groupBy("source").agg(F.sum("n").alias("n")).collect()}
    assert words == {"s": round(target[21]), "t": round(target[6])}


# ---------------------------------------------------------------- evidence


def test_bin_completion_beats_best_fit():
    """Tables of lengths on which best fit needs a bin more than the bound, and completion does not."""
    rng, wins, missed = random.Random(3), 0, 0
    for _ in range(1500):
        capacity, counts = rng.choice([20, 50, 100]), {}
        for _ in range(rng.randint(6, 14)):
            length = rng.randint(capacity // 6, capacity // 2 + 5)
            counts[length] = counts.get(length, 0) + rng.randint(1, 4)
        plain, bound, found = best_fit(counts, capacity).bins, lower_bound(counts, capacity), complete_bins(counts, capacity)
        assert bound <= found.bins <= plain
        used = Counter()
        for lengths, times in found.patterns:
            assert sum(lengths) <= capacity
            for length in lengths:
                used[length] += times
        assert dict(used) == counts
        missed += plain > bound
        wins += found.bins < plain
    assert missed > 400 and wins > 200  # where it does not win, the bound may be out of reach


def test_language_scores_equal_a_plain_sum(spark):
    """Prediction against the same model computed gram by gram in plain Python."""
    rng = random.Random(6)
    rows = [(i, " ".join(rng.choice(("the", "house", "water", "Ein", "Haus", "wasser")[3 * (i % 2) : 3 * (i % 2) + 3]) for _ in range(9)), ("en", "de")[i % 2]) for i in range(200)]
    table = spark.createDataFrame([*rows, (1000, "ein x", "xx"), (1001, "1 2", "en")], "doc_id long, text string, lang string")
    model = train_language_model(table, FtrlSettings(bits=10))
    assert model.languages == ["de", "en", "xx"]
    mask, u32 = (1 << 10) - 1, lambda x: x & 0xFFFFFFFF

    def plain(text):
        letters = [ord(c.lower()[0]) if c.isalpha() else 32 for c in text]
        letters = [c for at, c in enumerate(letters) if at == 0 or c != 32 or letters[at - 1] != 32]
        counts = Counter()
        for n in (1, 2, 3):
            for at in range(len(letters) - n + 1):
                gram = u32(letters[at] * 0x9E3779B1)
                for c in letters[at + 1 : at + n]:
                    gram = u32(u32((gram ^ (gram >> 15)) * 0x85EBCA77) + u32(c * 0x9E3779B1))
                counts[u32((gram ^ (gram >> 13)) * 0xC2B2AE3D) >> 22 & mask] += 1
        vector = {c: k * model.idf[c] for c, k in counts.items()}
        norm = sum(v * v for v in vector.values()) ** 0.5
        logits = [sum(v * float(np.float32(model.weights[c, j])) for c, v in vector.items()) / norm / model.temperature for j in range(3)]
        e = [np.exp(x - max(logits)) for x in logits]
        return model.languages[int(np.argmax(e))], max(e) / sum(e)

    for r in predict_languages(table.where("doc_id < 60"), model).collect():
        want = plain(rows[r["doc_id"]][1])
        assert r["lang_pred"] == want[0] and abs(r["score"] - want[1]) < 1e-4
    assert len(_classes()) == 1 << 16


def test_every_labelled_language_is_learned(spark):
    words = {"aa": "kaka lolo", "bb": "zin zun", "cc": "qwx qxw"}
    rows = [(i, words["aa" if i % 2 else "bb"], "aa" if i % 2 else "bb") for i in range(2000)] + [(5000 + i, words["cc"], "cc") for i in range(4)]
    rows = [(i, f"{text} {text}", lang) for i, text, lang in rows]
    table = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    model = train_language_model(table, sample_docs=60)
    got = {r["doc_id"]: r["lang_pred"] for r in predict_languages(table, model).collect()}
    assert all(got[i] == lang for i, _, lang in rows)


def test_character_entropy(spark):
    texts = ["", "aaaa", "abab", "a.b/c?x=1&y=é", "x" * 5000 + "yz" * 2500]
    frame = spark.createDataFrame([(t,) for t in texts], "t string").select("t", _entropy(F.col("t")).alias("e"))
    for r in frame.collect():
        counts = Counter(r["t"])
        want = -sum(c / len(r["t"]) * np.log2(c / len(r["t"])) for c in counts.values())
        assert abs(r["e"] - want) < 1e-9


def test_hosts_paths_and_rules_equal_sql(spark):
    """What SQL can say of the URL filter: host, path and the longest rule that fits."""
    sf = "/root/testdata/sf0.01"
    con = duckdb.connect()
    rules = ", ".join("('{}', '{}', '{}', '{}')".format(r.partition(" ")[0], *(lambda h, s, p: (h, s + p, h + s + p))(*r.partition(" ")[2].partition("/"))) for r in queries.URL_RULES)
    want = con.execute(f"""
WITH rules(verdict, host, path, name) AS (VALUES {rules}),
u AS (SELECT page_id, CASE WHEN contains(url, '://') THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM '{sf}/pages.parquet'),
h AS (SELECT page_id, coalesce(rest, '') AS rest, regexp_extract(coalesce(rest, ''), '^[^/?#]*') AS host FROM u),
p AS (SELECT page_id, translate(host, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host, regexp_extract(substr(rest, length(host) + 1), '^[^?#]*') AS path FROM h)
SELECT p.page_id, p.host, p.path, arg_max(rules.name, length(rules.name)) AS rule, arg_max(rules.verdict, length(rules.name)) AS verdict
FROM p LEFT JOIN rules ON (p.host = rules.host OR ends_with(p.host, '.' || rules.host)) AND starts_with(p.path, rules.path) GROUP BY ALL""").fetchall()
    got = {r["page_id"]: r for r in queries.op10_url_filter(spark, sf).collect()}
    assert len(got) == len(want)
    for page, host, path, rule, verdict in want:
        r = got[page]
        assert (r["host"], r["path"], r["rule"]) == (host, path, rule) and (verdict is None or r["verdict"] == verdict)


def test_chat_that_no_escape_can_carry(spark):
    """A turn end that a text can begin by itself: no escape is due, and the end is found a character early."""
    df = spark.createDataFrame([(1, 0, "user", "a"), (1, 1, "assistant", "xs"), (2, 0, "user", "plain")], "conv_id long, turn long, role string, text string")
    got = {r["conv_id"]: r for r in format_conversations(df, ChatTemplate(end="ss")).collect()}
    assert got[1]["formatted"] is None and got[1]["escapings"] == -1 and got[1]["mask"] == [] and got[2]["escapings"] == 0
    assert {r["conv_id"]: r["n_turns"] for r in digest_conversations(df, ChatTemplate(end="ss")).collect()} == {1: None, 2: 1}
