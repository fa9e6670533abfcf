"""The queries of this folder and their SQL, for ``__spark_entry__``."""

from __future__ import annotations

import os

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import edit_counts, exact_dedup, langid, mixing, pieces, quality, simhash, suffix_dedup, toxicity, window_index
from .common import documents

#: Folder of public vocabularies; a parameter, never copied.
TOKENIZERS = os.environ.get("INFERGUARD_TOKENIZERS", "/opt/tokenizers")


def op1_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pieces.encode_documents(documents(spark, sf_dir), pieces.Vocabulary.from_file(f"{TOKENIZERS}/piece_bpe_32k.model"))


def op2_langid(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    return langid.predict(docs, langid.fit(docs))


def op3_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return window_index.removed_words(documents(spark, sf_dir))


def op4_suffixes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.removed_bytes(documents(spark, sf_dir))


def op5_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = quality.quality_cascade(documents(spark, sf_dir).select("doc_id", "text"))
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    return toxicity.score(docs, toxicity.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))


def op7_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_components(documents(spark, sf_dir))


def op8_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = mixing.calibrated(documents(spark, sf_dir).select("doc_id", "text", "lang", "source"))
    chosen = out.where("chosen")
    return chosen.select("doc_id", F.col("mix_source").alias("source"), F.col("mix_lang").alias("lang"), F.col("mix_topic").alias("topic"), F.col("mix_tokens").alias("n_tokens"), F.round("probability", 6).alias("probability"))


def op8_mixing_bounded(spark: SparkSession, sf_dir: str) -> DataFrame:
    """op8_mixing with what full cells cannot give passed on to the others; its SQL has no such step."""
    out = mixing.calibrated(documents(spark, sf_dir).select("doc_id", "text", "lang", "source"), bounded=True).where("chosen")
    return out.select("doc_id", F.col("mix_source").alias("source"), F.col("mix_lang").alias("lang"), F.col("mix_topic").alias("topic"), F.col("mix_tokens").alias("n_tokens"), F.round("probability", 6).alias("probability"))


def op8_mixing_targets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Asked, reachable and fitted share of every label, and whether the asked one is met."""
    raked = mixing.rake_within(mixing.cells_of(mixing.described(documents(spark, sf_dir).select("doc_id", "text", "lang", "source"))))
    return mixing.target_report(raked).select("dimension", "label", "n_tokens", *[F.round(c, 6).alias(c) for c in ("asked", "reachable", "fitted")], "met")


def op9_edits(spark: SparkSession, sf_dir: str) -> DataFrame:
    return edit_counts.edited_counts(documents(spark, sf_dir), edit_counts.sample_script(F.col("n_chars")), edit_counts.load_ranks(f"{TOKENIZERS}/byte_bpe_50k.tiktoken"))


def op10_exact(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_groups(documents(spark, sf_dir))


def queries() -> dict:
    return {f.__name__: f for f in (op1_pieces, op2_langid, op3_windows, op4_suffixes, op5_quality, op6_toxicity, op7_simhash, op8_mixing, op8_mixing_bounded, op8_mixing_targets, op9_edits, op10_exact)}


QUALITY_SQL = r"""
WITH w AS (
  SELECT doc_id, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws FROM documents
), l AS (
  SELECT doc_id, t, ws, len(ws) AS n,
    list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS ls,
    CASE WHEN len(ws) >= 8 THEN list_transform(range(1, len(ws) - 6), lambda i: array_to_string(list_slice(ws, i, i + 7), ' ')) ELSE [] END AS wins
  FROM w
), u AS (SELECT doc_id, unnest(wins) AS win, unnest(range(1, len(wins) + 1)) AS i FROM l),
g AS (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, win) AS c FROM u),
p AS (SELECT doc_id, i, lead(i) OVER (PARTITION BY doc_id ORDER BY i) AS j FROM g WHERE c > 1),
r AS (SELECT doc_id, sum(CASE WHEN j IS NULL OR j - i > 8 THEN 8 ELSE j - i END) AS n_rep FROM p GROUP BY doc_id),
f AS (
  SELECT l.doc_id, n AS n_words, length(array_to_string(ws, '')) AS word_chars,
    len(regexp_extract_all(t, '[#*$%&|<>]')) AS n_symbols, len(ls) AS n_lines,
    len(ls) - len(list_distinct(ls)) AS n_dup_lines, coalesce(n_rep, 0) AS n_repeat_words,
    len(regexp_extract_all(t, '\p{L}')) AS letters, len(regexp_extract_all(t, '\p{Lu}')) AS capitals
  FROM l LEFT JOIN r ON l.doc_id = r.doc_id
)
SELECT doc_id, CAST(n_words AS BIGINT) AS n_words, CAST(word_chars AS BIGINT) AS word_chars, CAST(n_symbols AS BIGINT) AS n_symbols,
  CAST(n_dup_lines AS BIGINT) AS n_dup_lines, CAST(n_repeat_words AS BIGINT) AS n_repeat_words,
  (n_words < 20 OR 100 * n_repeat_words > 30 * n_words) AS base_failed,
  NOT (n_words < 20 OR 100 * n_repeat_words > 30 * n_words OR 10 * n_symbols > n_words OR word_chars < 2 * n_words OR word_chars > 14 * n_words
    OR 10 * n_dup_lines > 3 * n_lines OR 10 * letters < 6 * word_chars OR 2 * capitals > letters) AS kept
FROM f
"""

EXACT_SQL = r"""
WITH n AS (
  SELECT doc_id, length(coalesce(text, '')) AS size, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g') AS body FROM documents
)
SELECT doc_id, first_value(doc_id) OVER (PARTITION BY body ORDER BY size DESC, doc_id) AS keep_id,
  count(*) OVER (PARTITION BY body) AS group_size,
  row_number() OVER (PARTITION BY body ORDER BY size DESC, doc_id) = 1 AS kept, sha256(body) AS text_sha256
FROM n
"""

WINDOWS_SQL = r"""
WITH w AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws FROM documents),
s AS (
  SELECT doc_id, unnest(list_transform(range(1, len(ws) - 11), lambda i: array_to_string(list_slice(ws, i, i + 12), ' '))) AS win, unnest(range(1, len(ws) - 11)) AS i
  FROM w WHERE len(ws) >= 13
),
m AS (SELECT doc_id, i, min(doc_id) OVER (PARTITION BY win) AS least FROM s),
c AS (SELECT DISTINCT doc_id, i + k AS pos FROM m, (SELECT unnest(range(0, 13)) AS k) WHERE least < doc_id),
d AS (SELECT doc_id, list(pos) AS gone FROM c GROUP BY doc_id),
x AS (SELECT w.doc_id, ws, unnest(CASE WHEN len(ws) > 0 THEN ws ELSE [NULL] END) AS word, unnest(CASE WHEN len(ws) > 0 THEN range(1, len(ws) + 1) ELSE [0] END) AS pos FROM w),
y AS (SELECT x.doc_id, len(x.ws) AS n, x.pos, x.word, c.pos IS NOT NULL AS gone FROM x LEFT JOIN c ON x.doc_id = c.doc_id AND x.pos = c.pos)
SELECT doc_id, CAST(max(n) AS BIGINT) AS n_words, CAST(count(*) FILTER (WHERE gone) AS BIGINT) AS n_removed,
  sha256(coalesce(string_agg(word, ' ' ORDER BY pos) FILTER (WHERE NOT gone), '')) AS kept_sha256
FROM y GROUP BY doc_id
"""


def rake_sql(docs: str, rounds: int = 9) -> str:
    """Statements (a WITH list) that end in table mixed: doc_id, labels, n_tokens, probability."""
    ctes = [
        rf"""md AS (SELECT doc_id, coalesce(source, '(none)') AS s, coalesce(lang, '(none)') AS l,
          CASE WHEN contains(coalesce(text, ''), ' | ') THEN 'table' WHEN contains(coalesce(text, ''), 'icense') THEN 'licence' WHEN contains(coalesce(text, ''), '@') THEN 'contact'
            WHEN len(regexp_extract_all(coalesce(text, ''), '[0-9]')) * 50 > length(coalesce(text, '')) THEN 'numeric' ELSE 'prose' END AS t,
          len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS n FROM {docs})""",
        "mc AS (SELECT s, l, t, sum(n) AS n FROM md GROUP BY s, l, t HAVING sum(n) > 0)",
    ]
    for d in "slt":
        ctes.append(f"m{d} AS (SELECT {d}, pow(CAST(sum(n) AS DOUBLE), 0.5) AS raw FROM mc GROUP BY {d})")
        ctes.append(f"ma{d} AS (SELECT {d}, raw / (SELECT sum(raw) FROM m{d}) AS aim FROM m{d})")
    ctes.append("k0 AS (SELECT mc.s, mc.l, mc.t, n, CAST(n AS DOUBLE) AS w, mas.aim AS aim_s, mal.aim AS aim_l, mat.aim AS aim_t FROM mc JOIN mas ON mc.s = mas.s JOIN mal ON mc.l = mal.l JOIN mat ON mc.t = mat.t)")
    k = 0
    for _ in range(rounds):
        for d in "slt":
            ctes.append(f"k{k + 1} AS MATERIALIZED (SELECT s, l, t, n, w * aim_{d} / sum(w) OVER (PARTITION BY {d}) AS w, aim_s, aim_l, aim_t FROM k{k})")
            k += 1
    ctes.append(f"mp AS (SELECT s, l, t, round(least(1.0, 0.5 * (SELECT sum(n) FROM k{k}) * w / (SELECT sum(w) FROM k{k}) / n), 9) AS p FROM k{k})")
    ctes.append("mixed AS (SELECT md.doc_id, md.s, md.l, md.t, md.n, mp.p FROM md JOIN mp ON md.s = mp.s AND md.l = mp.l AND md.t = mp.t WHERE CAST(('0x' || substr(md5('mix:' || CAST(md.doc_id AS VARCHAR)), 1, 8)) AS BIGINT) / 4294967296.0 < mp.p)")
    return ",\n".join(ctes)


def oracle_sql() -> dict[str, str]:
    return {
        "op3_windows": WINDOWS_SQL,
        "op5_quality": QUALITY_SQL,
        "op8_mixing": f"WITH {rake_sql('documents')}\nSELECT doc_id, s AS source, l AS lang, t AS topic, CAST(n AS BIGINT) AS n_tokens, round(p, 6) AS probability FROM mixed",
        "op10_exact": EXACT_SQL,
    }
