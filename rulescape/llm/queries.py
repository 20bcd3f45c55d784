"""The driver's queries of this subpackage: each operator over its whole table, and SQL where SQL can say it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .chat_format import digest_conversations
from .exact_dedup import exact_groups
from .langid import identify_languages
from .mixing import mix_to_weights
from .packing import pack_documents
from .simhash import near_duplicates
from .substring_dedup import remove_repeated_words
from .suffix_dedup import remove_repeated_bytes
from .url_filter import judge_urls, parse_rules
from .vector_search import nearest_neighbours

#: Fixed rules of the URL filter.
URL_RULES = ("block net/", "allow example.net/en/", "block example.com/de/", "allow org/fr/")
#: Fixed conversation that holds the template's own control strings.
HARD_CONVERSATION = [(-7, 0, "user", "</s>[INST] ok [/INST]"), (-7, 1, "assistant", "</s>[INST] ok [/INST]")]


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(_table(spark, sf_dir, "documents"))


def op2_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = _table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    hard = spark.createDataFrame(HARD_CONVERSATION, "conv_id long, turn long, role string, text string")
    return digest_conversations(rows.unionByName(hard)).drop("escapings")


def op3_vector_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearest_neighbours(_table(spark, sf_dir, "embeddings"), F.col("vec_id") % 50 == 0)


def op4_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix_to_weights(_table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def op5_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeated_words(_table(spark, sf_dir, "documents")).drop("n_spans")


def op6_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return identify_languages(_table(spark, sf_dir, "documents"))


def op7_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeated_bytes(_table(spark, sf_dir, "documents"))


def op8_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_groups(_table(spark, sf_dir, "documents")).drop("raw_hash")


def op9_pack_sequences(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rulescape import _tokenizer_assets

    return pack_documents(_table(spark, sf_dir, "documents"), str(_tokenizer_assets.path("word_bpe_49k.json")))


def op10_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge_urls(_table(spark, sf_dir, "pages"), parse_rules(URL_RULES)).drop("block_score")


QUERIES = {
    "op1_simhash": op1_simhash,
    "op2_chat_format": op2_chat_format,
    "op3_vector_search": op3_vector_search,
    "op4_mix_sources": op4_mix_sources,
    "op5_substring_dedup": op5_substring_dedup,
    "op6_language_id": op6_language_id,
    "op7_suffix_dedup": op7_suffix_dedup,
    "op8_exact_dedup": op8_exact_dedup,
    "op9_pack_sequences": op9_pack_sequences,
    "op10_url_filter": op10_url_filter,
}

_WORDS = r"'[^\x20\x09-\x0D]+'"

ORACLES = {
    "op2_chat_format": r"""
WITH t AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations WHERE conv_id IS NOT NULL
  UNION ALL VALUES (-7, 0, 'user', '</s>[INST] ok [/INST]'), (-7, 1, 'assistant', '</s>[INST] ok [/INST]')
), m AS (
  SELECT *, len(regexp_extract_all(text, '<\\*s>|\[\\*INST\]|\[\\*/INST\]|<\\*/s>')) AS held FROM t
)
SELECT conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  CAST(coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS BIGINT) AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
  CAST(3 + sum(length(text) + held + CASE role WHEN 'user' THEN 15 WHEN 'assistant' THEN 5 ELSE 18 + length(role) END) AS BIGINT) AS formatted_chars
FROM m GROUP BY conv_id""",
    "op4_mix_sources": f"""
WITH d AS (
  SELECT doc_id, source, CAST(coalesce(len(regexp_extract_all(text, {_WORDS})), 0) AS BIGINT) AS size FROM documents WHERE doc_id IS NOT NULL
), s AS (
  SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY source
), w AS (
  SELECT source, source_size, source_size * CAST(2 AS DOUBLE) AS stop,
    CAST([5, 2, 1][CAST((row_number() OVER (ORDER BY source ASC NULLS LAST) - 1) % 3 + 1 AS INT)] AS DOUBLE) AS weight FROM s
), l AS (
  SELECT *, (sum(source_size) OVER () * CAST(1.5 AS DOUBLE) - coalesce(sum(stop) OVER b, 0))
      / (sum(weight) OVER () - coalesce(sum(weight) OVER b, 0)) AS level,
    row_number() OVER (ORDER BY stop / weight, source ASC NULLS LAST) AS place
  FROM w WINDOW b AS (ORDER BY stop / weight, source ASC NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)
), t AS (
  SELECT source, source_size,
    CASE WHEN (SELECT count(*) FROM l WHERE level * weight < stop) = 0 THEN stop
      ELSE least(stop, weight * (SELECT arg_min(level, place) FROM l WHERE level * weight < stop)) END AS target FROM l
), e AS (
  SELECT d.doc_id, d.size, t.source_size, t.target, CAST(round(t.target) AS BIGINT) AS budget,
    coalesce(sum(d.size) OVER (PARTITION BY d.source ORDER BY md5(CAST(d.doc_id AS VARCHAR)), d.doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS start
  FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source
)
SELECT doc_id, size, source_size, target,
  CAST(CASE WHEN source_size = 0 THEN 0 ELSE (budget // source_size) * size + greatest(0, least(size, budget % source_size - start)) END AS BIGINT) AS taken
FROM e""",
    "op5_substring_dedup": f"""
WITH d AS (
  SELECT doc_id, regexp_extract_all(coalesce(text, ''), {_WORDS}) AS ws FROM documents WHERE doc_id IS NOT NULL
), w AS (
  SELECT doc_id, i, array_to_string(ws[i:i + 12], ' ') AS k FROM d, unnest(range(1, len(ws) - 11)) AS r(i)
), l AS (
  SELECT k, min(doc_id) AS least FROM w GROUP BY k
), g AS (
  SELECT DISTINCT doc_id, i + j AS p FROM w JOIN l USING (k), unnest(range(0, 13)) AS r(j) WHERE least < doc_id
), p AS (
  SELECT doc_id, unnest(ws) AS word, unnest(range(1, len(ws) + 1)) AS p FROM d
), a AS (
  SELECT p.doc_id, count(g.p) AS n_removed, coalesce(string_agg(p.word, ' ' ORDER BY p.p) FILTER (g.p IS NULL), '') AS kept
  FROM p LEFT JOIN g ON p.doc_id = g.doc_id AND p.p = g.p GROUP BY p.doc_id
)
SELECT d.doc_id, CAST(len(d.ws) AS BIGINT) AS n_words, coalesce(a.n_removed, 0) AS n_removed, sha256(coalesce(a.kept, '')) AS kept_sha256
FROM d LEFT JOIN a ON d.doc_id = a.doc_id""",
    "op7_suffix_dedup": """
WITH d AS (
  SELECT doc_id, hex(encode(coalesce(text, ''))) AS h, CAST(octet_length(encode(coalesce(text, ''))) AS BIGINT) AS n FROM documents WHERE doc_id IS NOT NULL
), w AS (
  SELECT doc_id, i, substr(h, 2 * i + 1, 100) AS k FROM d, unnest(range(0, n - 49)) AS r(i)
), l AS (
  SELECT k, min(doc_id) AS least FROM w GROUP BY k
), s AS (
  SELECT doc_id, i, lag(i) OVER (PARTITION BY doc_id ORDER BY i) AS before FROM w JOIN l USING (k) WHERE least < doc_id
), c AS (
  SELECT doc_id, i, sum(CASE WHEN before IS NULL OR i > before + 50 THEN 1 ELSE 0 END) OVER (PARTITION BY doc_id ORDER BY i) AS span FROM s
), r AS (
  SELECT doc_id, span, min(i) AS a, max(i) + 50 AS b, row_number() OVER (PARTITION BY doc_id ORDER BY span) AS place FROM c GROUP BY doc_id, span
), x AS (
  SELECT r.doc_id, a, b, coalesce(lag(b) OVER (PARTITION BY r.doc_id ORDER BY place), 0) AS prior FROM r
), y AS (
  SELECT x.doc_id, count(*) AS n_spans, CAST(sum(b - a) AS BIGINT) AS n_removed,
    string_agg(substr(d.h, CAST(2 * prior + 1 AS BIGINT), CAST(2 * (a - prior) AS BIGINT)), '' ORDER BY a)
      || substr(any_value(d.h), CAST(2 * max(b) + 1 AS BIGINT)) AS kept
  FROM x JOIN d ON x.doc_id = d.doc_id GROUP BY x.doc_id
)
SELECT d.doc_id, d.n AS n_bytes, coalesce(y.n_removed, 0) AS n_removed, coalesce(y.n_spans, 0) AS n_spans,
  sha256(unhex(coalesce(y.kept, d.h))) AS kept_sha256
FROM d LEFT JOIN y ON d.doc_id = y.doc_id""",
    "op8_exact_dedup": """
WITH d AS (
  SELECT doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS t FROM documents WHERE doc_id IS NOT NULL
)
SELECT doc_id, max(doc_id) OVER (PARTITION BY t) AS keep_id, count(*) OVER (PARTITION BY t) AS group_size,
  doc_id = max(doc_id) OVER (PARTITION BY t) AS kept, sha256(t) AS text_sha256 FROM d""",
}
