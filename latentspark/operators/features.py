"""Features of documents and users, and a classifier evaluated by ROC area."""

from __future__ import annotations

from pyspark.ml.classification import LogisticRegression
from pyspark.ml.feature import HashingTF, VectorAssembler
from pyspark.sql import DataFrame, functions as F

from latentspark.operators.metrics import roc_area


def bag_of_words(tokens: DataFrame, buckets: int = 1 << 14) -> DataFrame:
    """(doc_id, words VECTOR): hashed counts."""
    docs = tokens.groupBy("doc_id").agg(F.collect_list("word").alias("ws"))
    return HashingTF(inputCol="ws", outputCol="words", numFeatures=buckets).transform(docs).select("doc_id", "words")


def topic_shares(theta: DataFrame, k: int) -> DataFrame:
    """(doc_id, topics VECTOR)."""
    wide = theta.groupBy("doc_id").agg(*[F.max(F.when(F.col("topic") == t, F.col("p"))).alias(f"p{t}") for t in range(k)])
    return VectorAssembler(inputCols=[f"p{t}" for t in range(k)], outputCol="topics").transform(wide).select("doc_id", "topics")


def features(kind: str, words: DataFrame | None = None, topics: DataFrame | None = None) -> DataFrame:
    """(doc_id, features) of one kind or both together."""
    if kind == "bow":
        return words.select("doc_id", F.col("words").alias("features"))
    if kind == "topics":
        return topics.select("doc_id", F.col("topics").alias("features"))
    both = words.join(topics, "doc_id")
    return VectorAssembler(inputCols=["words", "topics"], outputCol="features").transform(both).select("doc_id", "features")


def evaluate_roc(data: DataFrame, labels: DataFrame, folds: int = 2, reg: float = 0.01) -> DataFrame:
    """(fold, positives, negatives, auc): logistic regression on the other folds, folds by a hash of doc_id."""
    d = data.join(labels, "doc_id").withColumn("fold", F.pmod(F.xxhash64("doc_id"), F.lit(folds)).cast("int")).persist()
    out = None
    for f in range(folds):
        model = LogisticRegression(featuresCol="features", labelCol="label", regParam=reg, maxIter=20).fit(d.where(F.col("fold") != f))
        scored = model.transform(d.where(F.col("fold") == f))
        from pyspark.ml.functions import vector_to_array

        row = roc_area(scored.select(F.get(vector_to_array("probability"), F.lit(1)).alias("score"), "label")).select(F.lit(f).alias("fold"), "positives", "negatives", "auc")
        out = row if out is None else out.unionByName(row)
    return out
