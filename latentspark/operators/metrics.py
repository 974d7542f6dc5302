"""Cost and accuracy measures."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window as W, functions as F

from latentspark.functions.special import lgamma
from latentspark.operators.lda import ALPHA, BETA


def topic_log_lik(nwk: DataFrame, ndk: DataFrame, vocab_size: int, k: int, alpha: float | list[float] = ALPHA, beta: float = BETA) -> DataFrame:
    """Joint log-likelihood of words and topics with the parameters integrated out.

    Cells are grouped by their count first, so log-gamma is evaluated once for each distinct count (and topic, where
    ``alpha`` is a list of a prior for each topic).
    """
    def cells(df: DataFrame) -> DataFrame:
        return df.groupBy("n").agg(F.count(F.lit(1)).alias("c"))

    def totals(df: DataFrame, key: str) -> DataFrame:
        return cells(df.groupBy(key).agg(F.sum("n").alias("n")))

    if isinstance(alpha, list):
        prior = F.element_at(F.array(*[F.lit(float(a)) for a in alpha]), F.col("topic") + 1)
        hist = ndk.groupBy("topic", "n").agg(F.count(F.lit(1)).alias("c"))
        docs = hist.agg(F.sum(F.col("c") * (lgamma(F.col("n") + prior) - lgamma(prior))).alias("x"))
        return log_lik_by_count(cells(nwk), totals(nwk, "topic"), None, totals(ndk, "doc_id"), vocab_size, k, sum(alpha) / k, beta, docs)
    return log_lik_by_count(cells(nwk), totals(nwk, "topic"), cells(ndk), totals(ndk, "doc_id"), vocab_size, k, alpha, beta)


def log_lik_by_count(words: DataFrame, topics: DataFrame, docs: DataFrame | None, lengths: DataFrame, vocab_size: int, k: int, alpha: float = ALPHA, beta: float = BETA, of_docs: DataFrame | None = None) -> DataFrame:
    """The same from tables (n, c): how many cells of words and of documents, topics and documents hold n tokens; or ``of_docs``: (x) of the documents' cells."""
    def gain(hist: DataFrame, prior: float, sign: int = 1) -> DataFrame:
        return hist.agg(F.sum(F.lit(sign) * F.col("c") * (lgamma(F.col("n") + F.lit(prior)) - lgamma(F.lit(prior)))).alias("x"))

    of_docs = gain(docs, alpha) if of_docs is None else of_docs
    parts = gain(words, beta).unionByName(gain(topics, vocab_size * beta, -1)).unionByName(of_docs).unionByName(gain(lengths, k * alpha, -1))
    return parts.agg(F.sum("x").alias("log_lik"))


def perplexity(z: DataFrame, k: int, vocab_size: int, alpha: float = ALPHA, beta: float = BETA) -> DataFrame:
    """exp of minus the mean log predictive of tokens (doc_id, word_id, z)."""
    from latentspark.operators.lda import _wide

    words, docs = _wide(z, "word_id", k, "w"), _wide(z, "doc_id", k, "d")
    totals = z.agg(*[F.sum(F.when(F.col("z") == t, 1).otherwise(0)).alias(f"t{t}") for t in range(k)])
    bag = z.groupBy("doc_id", "word_id").agg(F.count(F.lit(1)).alias("c"))
    j = bag.join(words, "word_id").join(docs, "doc_id").join(F.broadcast(totals))  # totals is one row
    n = sum((F.col(f"d{t}") for t in range(1, k)), F.col("d0"))
    p = F.lit(0.0)
    for t in range(k):
        p = p + (F.col(f"d{t}") + alpha) / (n + k * alpha) * (F.col(f"w{t}") + beta) / (F.col(f"t{t}") + vocab_size * beta)
    return j.agg(F.sum("c").alias("n_tokens"), F.round(F.exp(-F.sum(F.col("c") * F.log(p)) / F.sum("c")), 4).alias("perplexity"))


def contingency(pairs: DataFrame) -> DataFrame:
    return pairs.groupBy("found", "truth").agg(F.count(F.lit(1)).alias("n"))


def nmi(pairs: DataFrame) -> DataFrame:
    """Normalised mutual information (geometric mean) and purity of (found, truth)."""
    c = contingency(pairs)
    total = W.partitionBy()
    c = c.withColumn("a", F.sum("n").over(W.partitionBy("truth"))).withColumn("b", F.sum("n").over(W.partitionBy("found"))).withColumn("t", F.sum("n").over(total)).withColumn("m", F.max("n").over(W.partitionBy("found")))
    first = lambda key: F.row_number().over(W.partitionBy(key).orderBy(F.desc("n"), "found", "truth")) == 1
    c = c.withColumn("fa", first("truth")).withColumn("fb", first("found"))
    share = lambda x: F.col(x) / F.col("t")
    mi = F.sum(share("n") * F.log(F.col("n") * F.col("t") / (F.col("a") * F.col("b"))))
    ha = -F.sum(F.when(F.col("fa"), share("a") * F.log(share("a"))))
    hb = -F.sum(F.when(F.col("fb"), share("b") * F.log(share("b"))))
    return c.agg(F.round(mi / F.sqrt(ha * hb), 6).alias("nmi"), F.round(F.sum(F.when(F.col("fb"), share("m"))), 6).alias("purity"))


def roc_area(scores: DataFrame, *keys: str) -> DataFrame:
    """Area under the ROC curve of (score, label) by rank sums with mid-ranks.

    Ties share the mean of their ranks.  Scores are grouped first; the running count is over the
    distinct scores of each key.
    """
    g = scores.groupBy(*keys, "score").agg(F.count(F.lit(1)).alias("n"), F.sum("label").alias("pos"))
    w = W.partitionBy(*keys).orderBy("score").rowsBetween(W.unboundedPreceding, W.currentRow)
    g = g.withColumn("mid", F.sum("n").over(w) - (F.col("n") - 1) / 2)
    a = g.groupBy(*keys).agg(F.sum(F.col("mid") * F.col("pos")).alias("r"), F.sum("pos").alias("p"), F.sum(F.col("n") - F.col("pos")).alias("q"))
    return a.select(*keys, F.col("p").alias("positives"), F.col("q").alias("negatives"), F.round((F.col("r") - F.col("p") * (F.col("p") + 1) / 2) / (F.col("p") * F.col("q")), 6).alias("auc"))


def iters_to_reach(trace: DataFrame, level: float, *keys: str) -> DataFrame:
    return trace.where(F.col("value") >= level).groupBy(*keys).agg(F.min("epoch").alias("epoch"))


def tv_distance(a: DataFrame, b: DataFrame, keys: list[str], outcome: str, p: str = "p") -> DataFrame:
    """Total variation between two tables of distributions."""
    j = a.select(*keys, outcome, F.col(p).alias("_p")).join(b.select(*keys, outcome, F.col(p).alias("_q")), [*keys, outcome], "full")
    return j.groupBy(*keys).agg((F.sum(F.abs(F.coalesce("_p", F.lit(0.0)) - F.coalesce("_q", F.lit(0.0)))) / 2).alias("tv"))


def ess(weights: DataFrame, *keys: str, log_w: str = "log_w") -> DataFrame:
    """Effective sample size from log-weights, scaled by the largest."""
    top = F.max(log_w).over(W.partitionBy(*keys))
    w = weights.withColumn("_w", F.exp(F.col(log_w) - top))
    return w.groupBy(*keys).agg((F.pow(F.sum("_w"), 2) / F.sum(F.col("_w") * F.col("_w"))).alias("ess"))


def mixing(trace: DataFrame) -> DataFrame:
    """Potential scale reduction over chains and lag-one autocorrelation of (chain, epoch, value)."""
    lagged = trace.withColumn("_l", F.lag("value").over(W.partitionBy("chain").orderBy("epoch")))
    per = lagged.groupBy("chain").agg(F.count(F.lit(1)).alias("n"), F.avg("value").alias("m"), F.var_samp("value").alias("v"), F.corr("value", "_l").alias("c"))
    return per.agg(
        F.count(F.lit(1)).alias("chains"), F.round(F.sqrt(((F.max("n") - 1) / F.max("n") * F.avg("v") + F.var_samp("m")) / F.avg("v")), 6).alias("r_hat"), F.round(F.avg("c"), 6).alias("autocorrelation")
    )


def footprint(**tables: DataFrame) -> DataFrame:
    """Rows and columns of state tables, one row each."""
    out = None
    for name, df in tables.items():
        row = df.agg(F.count(F.lit(1)).alias("n_rows")).select(F.lit(name).alias("state"), "n_rows", F.lit(len(df.columns)).cast("long").alias("n_columns"))
        out = row if out is None else out.unionByName(row)
    return out
