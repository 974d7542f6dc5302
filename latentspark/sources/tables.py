"""The given tables and corpora derived from them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window as W, functions as F

WORD = r"\p{L}+"


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def words_of(text: str = "text", pattern: str = WORD) -> Column:
    """The lower-case words of a text in order."""
    return F.expr(f"regexp_extract_all(lower({text}), '{pattern}', 0)".replace("\\", "\\\\"))


def tokenise(docs: DataFrame, pattern: str = WORD, text: str = "text", doc: str = "doc_id") -> DataFrame:
    """(doc_id, pos, word), positions from 0 in text order."""
    return docs.select(F.col(doc).alias("doc_id"), F.posexplode(words_of(text, pattern)).alias("pos", "word"))


def rank_words(counts: DataFrame) -> DataFrame:
    """word_id from 0 by falling n, ties by word, without sorting the vocabulary in one task.

    Words are numbered inside groups of equal n and equal first two letters; the groups' offsets are a
    running sum over a table that has one row for each such group.
    """
    keyed = counts.withColumn("_head", F.substring("word", 1, 2))
    groups = keyed.groupBy("n", "_head").agg(F.count(F.lit(1)).alias("_k"))
    before = W.orderBy(F.desc("n"), F.asc("_head")).rowsBetween(W.unboundedPreceding, -1)
    groups = groups.select("n", "_head", F.coalesce(F.sum("_k").over(before), F.lit(0)).alias("_offset"))
    inside = W.partitionBy("n", "_head").orderBy("word")
    ranked = keyed.withColumn("_row", F.row_number().over(inside) - 1).join(groups, ["n", "_head"])
    return ranked.select("word", (F.col("_offset") + F.col("_row")).cast("int").alias("word_id"), "n", *[c for c in counts.columns if c not in ("word", "n")])


def build_vocab(tokens: DataFrame, min_count: int = 20, max_df: float | None = None, n_docs: int | None = None, size: int | None = None) -> DataFrame:
    """(word, word_id, n, df): words with enough occurrences, optionally not in too many documents, optionally the top ``size``."""
    counts = tokens.groupBy("word").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("doc_id").alias("df")).where(F.col("n") >= min_count)
    if max_df is not None:
        counts = counts.where(F.col("df") <= max_df * n_docs)
    vocab = rank_words(counts)
    return vocab if size is None else vocab.where(F.col("word_id") < size)


def number_words(tokens: DataFrame, min_count: int, cut) -> DataFrame:
    """(word, word_id) as in ``build_vocab``; ``cut`` writes the counts, so the texts are read once."""
    counts = cut(tokens.groupBy("word").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= min_count))
    return cut(rank_words(counts).select("word", "word_id"))


def extend_vocab(vocab: DataFrame, tokens: DataFrame, min_count: int = 1) -> DataFrame:
    """Known words with their ids, and new ones numbered after them; known ids never move."""
    fresh = tokens.join(vocab.select("word"), "word", "left_anti").groupBy("word").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("doc_id").alias("df")).where(F.col("n") >= min_count)
    known = vocab.agg(F.coalesce(F.max("word_id") + 1, F.lit(0)).alias("_known"))
    ranked = rank_words(fresh).join(F.broadcast(known))  # known is one row
    return vocab.select("word", "word_id", "n", "df").unionByName(ranked.select("word", (F.col("word_id") + F.col("_known")).cast("int").alias("word_id"), "n", "df"))


def to_ids(tokens: DataFrame, vocab: DataFrame) -> DataFrame:
    """(doc_id, pos, word_id) of the tokens in the vocabulary."""
    return tokens.join(vocab.select("word", "word_id"), "word").select("doc_id", "pos", "word_id")


def to_evidence(ids: DataFrame, layout: str = "token") -> DataFrame:
    """One row for each document: its word ids in order, or its distinct ids with counts."""
    if layout == "token":
        packed = F.array_sort(F.collect_list(F.struct("pos", "word_id")))
        return ids.groupBy("doc_id").agg(packed.alias("p")).select("doc_id", F.col("p.pos").alias("pos"), F.col("p.word_id").alias("words"))
    if layout == "unique":
        bag = ids.groupBy("doc_id", "word_id").agg(F.count(F.lit(1)).alias("c"))
        return bag.groupBy("doc_id").agg(F.array_sort(F.collect_list(F.struct("word_id", "c"))).alias("p")).select("doc_id", F.col("p.word_id").alias("words"), F.col("p.c").alias("counts"))
    raise ValueError(layout)


def baskets(lineitem: DataFrame, orders: DataFrame) -> DataFrame:
    """Customers as documents, parts as words: (doc_id, word_id, n)."""
    return lineitem.join(orders, lineitem["l_orderkey"] == orders["o_orderkey"]).groupBy(F.col("o_custkey").alias("doc_id"), F.col("l_partkey").alias("word_id")).agg(F.count(F.lit(1)).alias("n"))


def day_index(ts: Column, start: str = "2024-01-01") -> Column:
    return F.datediff(F.to_date(ts), F.lit(start).cast("date"))


def user_days(events: DataFrame) -> DataFrame:
    """(user_id, day, day_idx, actions): one row for each user and day, actions in time order."""
    day = F.to_date("ts")
    packed = F.array_sort(F.collect_list(F.struct("ts", "event_id", "event_type")))
    return events.groupBy("user_id", day.alias("day")).agg(packed.alias("p")).select("user_id", "day", day_index(F.col("day")).alias("day_idx"), F.col("p.event_type").alias("actions"))


def html_text(pages: DataFrame) -> DataFrame:
    """(page_id, text) with scripts, styles and tags removed and the commonest references decoded."""
    t = F.regexp_replace("html", r"(?is)<(script|style)[^>]*>.*?</\1>", " ")
    t = F.regexp_replace(t, r"(?s)<!--.*?-->", " ")
    t = F.regexp_replace(t, r"(?s)<[^>]*>", " ")
    for name, char in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&amp;", "&")):
        t = F.replace(t, F.lit(name), F.lit(char))
    return pages.select("page_id", t.alias("text"))
