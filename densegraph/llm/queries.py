"""The registered queries of this subpackage: each applies an operator with production parameters to whole tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import ship
from . import chat, decontam, langid, lm, neardup, packing, quality, scratch, sentences, suffix, tokenfile

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(f):
    QUERIES[f.__name__] = f
    return f


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    ship(spark)
    scratch.small_batches(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


@query
def op5_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = decontam.decontaminate(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"), window=10)
    return found.select(
        "doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated")
    )


@query
def op7_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = scratch.new_path(spark, "tokens")
    tokenfile.write(table(spark, sf_dir, "documents"), path, end_id=2)
    return tokenfile.read(spark, path)


@query
def op10_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"), end_id=1, capacity=4096)


@query
def op3_bottom_k_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.near_duplicates(table(spark, sf_dir, "documents"), percent=85)


@query
def op1_line_frequency_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.quality_rules(table(spark, sf_dir, "documents")).drop("removed")


ORACLES["op1_line_frequency_rules"] = r"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS text, coalesce(source, '') AS host FROM documents),
w AS (SELECT doc_id, list_filter(regexp_split_to_array(text, '[\x20\x09-\x0D]+'), lambda x: x <> '') AS words,
        list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines,
        CAST(length(text) - length(regexp_replace(text, '[#*$%&|<>]', '', 'g')) AS BIGINT) AS n_symbols,
        CAST(length(regexp_replace(text, '[\x20\x09-\x0D]', '', 'g')) AS BIGINT) AS word_chars FROM d),
r AS (SELECT doc_id, i, words[i] || ' ' || words[i + 1] || ' ' || words[i + 2] AS run
      FROM (SELECT doc_id, words, unnest(range(1, len(words) - 1)) AS i FROM w)),
rep AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, run) AS c FROM r) WHERE c > 1),
cov AS (SELECT doc_id, count(DISTINCT j) AS n FROM (SELECT doc_id, unnest([i, i + 1, i + 2]) AS j FROM rep) GROUP BY doc_id),
base AS (SELECT w.doc_id, CAST(len(words) AS BIGINT) AS n_words, word_chars, n_symbols,
           CAST(len(lines) - len(list_distinct(lines)) AS BIGINT) AS n_dup_lines, CAST(coalesce(cov.n, 0) AS BIGINT) AS n_repeat_words
         FROM w LEFT JOIN cov ON w.doc_id = cov.doc_id),
l AS (SELECT doc_id, host, trim(regexp_replace(lower(line), '[^\p{L}\p{N}]+', ' ', 'g')) AS norm,
        len(list_filter(regexp_split_to_array(line, '[\x20\x09-\x0D]+'), lambda x: x <> '')) AS n
      FROM (SELECT doc_id, host, unnest(string_split(text, chr(10))) AS line FROM d)),
hosts AS (SELECT host, count(DISTINCT doc_id) AS in_host FROM d GROUP BY host),
freq AS (SELECT c.host, c.norm FROM (SELECT host, norm, count(DISTINCT doc_id) AS n_docs FROM l WHERE norm <> '' GROUP BY host, norm) c
         JOIN hosts ON c.host = hosts.host WHERE n_docs > 10 AND n_docs > 0.001 * in_host),
v AS (SELECT l.doc_id, sum(n) AS n_all, sum(CASE WHEN freq.norm IS NOT NULL THEN n ELSE 0 END) AS n_out
      FROM l LEFT JOIN freq ON l.host = freq.host AND l.norm = freq.norm WHERE l.norm <> '' GROUP BY l.doc_id)
SELECT base.*, (n_words < 50 OR 100 * n_repeat_words > 50 * n_words) AS base_failed,
  CAST(coalesce(n_out, 0) AS BIGINT) AS n_removed_words, coalesce(n_all - n_out < 0.3 * n_all, false) AS depleted,
  (NOT (n_words < 50 OR 100 * n_repeat_words > 50 * n_words) AND NOT coalesce(n_all - n_out < 0.3 * n_all, false)) AS kept
FROM base LEFT JOIN v ON base.doc_id = v.doc_id
"""


@query
def op8_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = suffix.remove_repeats(table(spark, sf_dir, "documents"), length=100)
    removed = F.aggregate("spans", F.lit(0).cast("long"), lambda n, s: n + s.end - s.start)
    return found.select("doc_id", "n_bytes", removed.alias("n_removed"), F.size("spans").cast("long").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256"))


@query
def op4_word_first_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    out = langid.held_out(F.col("doc_id"), 3, 1)
    model = langid.train(docs.where(~out).select("text", "lang"))
    return langid.identify(docs, model).select("doc_id", out.alias("held_out"), "lang_pred", "score")


@query
def op9_bloom_filter_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm.score(table(spark, sf_dir, "documents"), folds=7, fold=2)


@query
def op2_sentence_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = sentences.remove_repeats(table(spark, sf_dir, "documents"), run=3)
    return found.select("doc_id", "n_sentences", "n_removed", F.size("removed").cast("long").alias("n_spans"), "kept_text")


@query
def op6_preference_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The table names no preferences, so each conversation is chosen over itself with its last answer replaced by
    another conversation's: a pair shares all turns before that answer."""
    pairs = chat.formatted(chat.answered_otherwise(chat.conversations(table(spark, sf_dir, "conversations"))))
    flat = lambda c: F.array_join(F.transform(c, lambda s: F.concat_ws("-", s.start.cast("string"), s.end.cast("string"))), ",")
    return pairs.withColumns({"chosen_mask": flat("chosen_mask"), "rejected_mask": flat("rejected_mask")})


ORACLES["op6_preference_pairs"] = r"""
WITH t AS (SELECT DISTINCT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations WHERE conv_id IS NOT NULL),
n AS (SELECT *, row_number() OVER (PARTITION BY conv_id ORDER BY turn NULLS FIRST, role, text) AS k FROM t),
l AS (SELECT conv_id, max(k) AS last FROM n WHERE role = 'assistant' GROUP BY conv_id),
a AS (SELECT n.conv_id, n.text FROM n JOIN l ON n.conv_id = l.conv_id AND n.k = l.last),
b AS (SELECT n.conv_id, n.k, n.role, n.text, CASE WHEN n.k = l.last THEN coalesce(a.text, '') ELSE n.text END AS swapped
      FROM n LEFT JOIN l ON n.conv_id = l.conv_id LEFT JOIN a ON a.conv_id = xor(n.conv_id, 1)),
d AS (SELECT conv_id, coalesce(min(CASE WHEN text <> swapped THEN k END), 1000000) - 1 AS cut FROM b GROUP BY conv_id),
s AS (SELECT b.conv_id AS pair_id, 0 AS side, k, role, text, cut FROM b JOIN d ON b.conv_id = d.conv_id
      UNION ALL SELECT b.conv_id, 1, k, role, swapped, cut FROM b JOIN d ON b.conv_id = d.conv_id),
r AS (SELECT *, '<|' || role || '|>' || chr(10) || text || '<|end|>' || chr(10) AS line, length(role) + 5 AS head FROM s),
o AS (SELECT *, coalesce(sum(length(line)) OVER (PARTITION BY pair_id, side, k > cut ORDER BY k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS pos FROM r)
SELECT pair_id, CAST(sum(CASE WHEN side = 0 AND k <= cut THEN 1 ELSE 0 END) AS BIGINT) AS n_prompt_turns,
  coalesce(string_agg(line, '' ORDER BY k) FILTER (WHERE side = 0 AND k <= cut), '') AS prompt,
  coalesce(string_agg(line, '' ORDER BY k) FILTER (WHERE side = 0 AND k > cut), '') AS chosen,
  coalesce(string_agg(CAST(CAST(pos + head AS BIGINT) AS VARCHAR) || '-' || CAST(CAST(pos + length(line) AS BIGINT) AS VARCHAR), ',' ORDER BY k) FILTER (WHERE side = 0 AND k > cut AND role = 'assistant'), '') AS chosen_mask,
  coalesce(string_agg(line, '' ORDER BY k) FILTER (WHERE side = 1 AND k > cut), '') AS rejected,
  coalesce(string_agg(CAST(CAST(pos + head AS BIGINT) AS VARCHAR) || '-' || CAST(CAST(pos + length(line) AS BIGINT) AS VARCHAR), ',' ORDER BY k) FILTER (WHERE side = 1 AND k > cut AND role = 'assistant'), '') AS rejected_mask
FROM o GROUP BY pair_id
"""
