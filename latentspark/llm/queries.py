"""The thin queries over the operators of this package, and SQL for those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from .decontaminate import contaminated
from .editprint import edit_fingerprints, near_pairs
from .html_text import extract_text
from .kernel import table
from .langid import language_id
from .line_dedup import line_dedup
from .lm import score_texts
from .mixing import mix_sources
from .ngram_join import near_classes
from .quality import weak_quality
from .toxicity import toxicity

Query = Callable[[SparkSession, str], DataFrame]


def fold(modulus: int) -> Column:
    return F.pmod(F.crc32(F.col("doc_id").cast("string")), F.lit(modulus))


def held_out(modulus: int, remainder: int) -> Column:
    """Never null: a row without doc_id is not held out."""
    return F.coalesce(fold(modulus) == remainder, F.lit(False))


def op1_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_classes(table(spark, sf_dir, "documents"))


SQL_OP1 = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents),
s AS (SELECT doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 5 THEN [array_to_string(w, ' ')]
        ELSE list_distinct(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' '))) END AS s FROM w),
x AS (SELECT doc_id, len(s) AS n, unnest(s) AS g FROM s),
links AS (SELECT a.doc_id AS a, b.doc_id AS b FROM x a JOIN x b ON a.g = b.g AND a.doc_id <> b.doc_id
          GROUP BY a.doc_id, b.doc_id, a.n, b.n HAVING 100 * count(*) >= 75 * (a.n + b.n - count(*))),
reach AS (SELECT a, b FROM links UNION SELECT r.a, l.b FROM reach r JOIN links l ON r.b = l.a)
SELECT doc_id, len(s)::BIGINT AS n_shingles, least(doc_id, coalesce((SELECT min(b) FROM reach WHERE a = doc_id), doc_id)) AS component_id FROM s
"""


def op2_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = line_dedup(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", "n_lines", "n_dropped", "kept_sha256")


SQL_OP2 = r"""
WITH d AS (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS lines FROM documents),
l AS (SELECT doc_id, unnest(range(1, len(lines) + 1)) AS pos, unnest(lines) AS line FROM d),
k AS (SELECT *, translate(trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key FROM l),
hot AS (SELECT key, max(doc_id) AS keeper FROM k WHERE length(key) >= 40 GROUP BY key HAVING count(DISTINCT doc_id) >= 5),
m AS (SELECT k.*, (hot.key IS NOT NULL AND k.doc_id <> hot.keeper) AS gone FROM k LEFT JOIN hot USING (key))
SELECT doc_id, count(*)::BIGINT AS n_lines, (count(*) FILTER (gone))::BIGINT AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (NOT gone), '')) AS kept_sha256
FROM m GROUP BY doc_id
"""


def op3_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    labels = table(spark, sf_dir, "labels").where(F.coalesce(fold(3) != 1, F.lit(False)))
    out = toxicity(table(spark, sf_dir, "documents").select("doc_id", "text"), labels)
    return out.select("doc_id", held_out(3, 1).alias("held_out"), "score", (F.col("score") >= 0.7).cast("int").alias("predicted"), "spans")


def op5_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix_sources(table(spark, sf_dir, "documents").select("doc_id", "source", "text"))


SQL_OP5 = """
WITH mass AS (SELECT coalesce(source, chr(0) || 'none') AS s, coalesce(sum(length(text)), 0)::DOUBLE AS mass FROM documents GROUP BY 1),
rates AS (SELECT s, CASE WHEN mass = 0 THEN 1.0 ELSE pow(mass, 0.7) / sum(pow(mass, 0.7)) OVER () * sum(mass) OVER () / mass END AS rate FROM mass),
cdf AS (SELECT s, k, sum(exp(-rate + k * ln(rate) - lgamma(k + 1))) OVER (PARTITION BY s ORDER BY k) AS c FROM rates, range(0, 60) t(k)),
u AS (SELECT *, ('0x' || substr(md5('mix:' || doc_id), 1, 13))::BIGINT / 4503599627370496.0 AS u FROM documents),
n AS (SELECT doc_id, source, text, (SELECT count(*) FROM cdf WHERE cdf.s = coalesce(u.source, chr(0) || 'none') AND c <= u.u) AS n_copies FROM u)
SELECT doc_id, source, text, copy::INTEGER AS copy, n_copies::INTEGER AS n_copies, md5('mix:' || doc_id || ':' || copy) AS shuffle_key
FROM (SELECT *, unnest(range(1, n_copies + 1)) AS copy FROM n WHERE n_copies > 0)
"""


def op7_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    training = docs.where(F.coalesce(fold(4) != 2, F.lit(False))).select("text", "lang")
    out = language_id(docs.select("doc_id", "text"), training)
    return out.select("doc_id", held_out(4, 2).alias("held_out"), "lang_pred", "score", "rejected")


def op4_weak_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return weak_quality(table(spark, sf_dir, "documents").select("doc_id", "text")).drop("text")


def op6_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op8_context_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document scored by the mixing model that the rows with remainder other than 1 train; a row without doc_id is neither learned from nor held out."""
    out = score_texts(table(spark, sf_dir, "documents"), fold(5) != 1)
    return out.withColumn("held_out", held_out(5, 1))


def op9_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract_text(table(spark, sf_dir, "pages"))


def op10_edit_fingerprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    return edit_fingerprints(table(spark, sf_dir, "documents"))


def edit_near_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bands and verification of operator 10: pairs of fingerprints alike, one text for each fingerprint, and the links of equal ones to it."""
    return near_pairs(table(spark, sf_dir, "documents"))


def queries() -> dict[str, Query]:
    return {"op1_ngram_join": op1_ngram_join, "op2_line_dedup": op2_line_dedup, "op3_toxicity": op3_toxicity, "op4_weak_quality": op4_weak_quality, "op5_mix_sources": op5_mix_sources, "op6_decontaminate": op6_decontaminate, "op7_language_id": op7_language_id, "op8_context_mixing": op8_context_mixing, "op9_html_text": op9_html_text, "op10_edit_fingerprint": op10_edit_fingerprint, "edit_near_pairs": edit_near_pairs}


def oracle_sql() -> dict[str, str]:
    return {"op1_ngram_join": SQL_OP1, "op2_line_dedup": SQL_OP2, "op5_mix_sources": SQL_OP5}
