"""Mixing sources to target weights by Poisson replication (operator 5).

DataFrame functions only.  Each source s has a mass (code points of its texts) and a target weight; its
mean repetition is weight / sum of weights * budget * total mass / mass.  A document's count is the
inverse of the Poisson distribution with that mean at a uniform that is a hash of seed and doc_id, so a
retried task draws the same.  Documents are exploded by their counts, and the copies go to partitions
by a hash of the copy and are sorted there by another: a global shuffle that needs no sampling pass.

The masses are one aggregated row for each source.  Up to ``source_bound`` sources they are broadcast;
beyond it the rates are repeated over ``salts`` and joined by (source, salt), so one hot source spreads.

Rules for odd input: a null source is a source of its own; null and empty texts weigh nothing; a source
without mass has the mean ``budget``; a source that explicit targets do not name has the mean 0;
rows that repeat a doc_id get the same count; an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F

from .kernel import materialise

NONE = "\u0000none"


def uniform(seed: str, *keys) -> Column:
    """A number in [0, 1) with 52 bits, a pure function of seed and keys."""
    text = F.concat_ws(":", F.lit(seed), *[F.coalesce(F.col(k).cast("string"), F.lit("null")) for k in keys])
    return F.conv(F.substring(F.md5(text), 1, 13), 16, 10).cast("long") / F.lit(float(1 << 52))


def poisson_steps(rate: Column) -> Column:
    """Poisson(rate) probabilities of at most 0, 1, 2, ... up to where the rest is below 2^-52."""
    top = F.ceil(rate + 12 * F.sqrt(rate) + 24).cast("int")
    start = F.struct((-rate).alias("log"), F.array(F.exp(-rate)).alias("cdf"))
    grow = lambda a, k: F.struct(
        (a["log"] + F.log(rate) - F.log(k)).alias("log"),
        F.concat(a["cdf"], F.array(F.element_at(a["cdf"], -1) + F.exp(a["log"] + F.log(rate) - F.log(k)))).alias("cdf"),
    )
    return F.when(rate <= 0, F.array(F.lit(1.0))).otherwise(F.aggregate(F.sequence(F.lit(1), top), start, grow, lambda a: a["cdf"]))


def source_rates(docs: DataFrame, targets: dict[str, float] | None = None, alpha: float = 0.7, budget: float = 1.0) -> DataFrame:
    """(_source, mass, rate) of every source; without targets the weights are mass ** alpha."""
    mass = docs.groupBy(F.coalesce("source", F.lit(NONE)).alias("_source")).agg(F.coalesce(F.sum(F.length("text")), F.lit(0)).alias("mass"))
    if targets is None:
        mass = mass.withColumn("weight", F.pow(F.col("mass").cast("double"), F.lit(alpha)))
    else:
        pairs = F.map_from_arrays(F.array(*[F.lit(k) for k in targets]), F.array(*[F.lit(float(v)) for v in targets.values()])) if targets else F.lit(None).cast("map<string,double>")
        mass = mass.withColumn("weight", F.coalesce(F.element_at(pairs, F.col("_source")), F.lit(0.0)))
    both = mass.agg(F.sum("weight").alias("_weights"), F.sum("mass").alias("_total"))
    rate = F.when(F.col("mass") == 0, F.lit(float(budget))).when(F.col("_weights") == 0, F.lit(0.0)).otherwise(F.col("weight") / F.col("_weights") * budget * F.col("_total") / F.col("mass"))
    return mass.join(F.broadcast(both)).select("_source", "mass", rate.alias("rate"))  # both is one row


def mix_sources(docs: DataFrame, targets: dict[str, float] | None = None, alpha: float = 0.7, budget: float = 1.0, seed: str = "mix", source_bound: int = 100_000, salts: int = 64) -> DataFrame:
    """The copies: columns of ``docs`` with copy, n_copies and shuffle_key."""
    new = ("copy", "n_copies", "shuffle_key")
    docs = docs.select(*[c for c in docs.columns if c not in new])
    steps = materialise(source_rates(docs, targets, alpha, budget).select("_source", poisson_steps(F.col("rate")).alias("_steps")))
    rows = docs.withColumn("_source", F.coalesce("source", F.lit(NONE))).withColumn("_u", uniform(seed, "doc_id"))
    if steps.count() <= source_bound:
        rows = rows.join(F.broadcast(steps), "_source")
    else:
        rows = rows.withColumn("_salt", F.pmod(F.xxhash64("doc_id"), F.lit(salts))).join(steps.withColumn("_salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salts - 1).cast("long")))), ["_source", "_salt"])
    n = F.size(F.filter("_steps", lambda c: c <= F.col("_u")))
    copies = rows.withColumn("n_copies", n).where("n_copies > 0").withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("n_copies"))))
    key = F.md5(F.concat_ws(":", F.lit(seed), F.coalesce(F.col("doc_id").cast("string"), F.lit("null")), F.col("copy").cast("string")))
    return copies.select(*docs.columns, "copy", "n_copies", key.alias("shuffle_key")).repartition("shuffle_key").sortWithinPartitions("shuffle_key")
