"""Relational operators around the samplers that need more than one built-in call."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window as W, functions as F


def salted_join(left: DataFrame, right: DataFrame, key: str, salts: int = 8, hot: DataFrame | None = None) -> DataFrame:
    """Equi-join in which each key of ``left`` is spread over ``salts`` partitions; with ``hot`` (key) only those keys are."""
    salt = F.pmod(F.xxhash64(*[F.col(c) for c in left.columns if c != key]), F.lit(salts)).cast("int")
    if hot is None:
        a = left.withColumn("_salt", salt)
        b = right.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
        return a.join(b, [key, "_salt"]).drop("_salt")
    marked = F.broadcast(hot.select(key).distinct().withColumn("_hot", F.lit(True)))  # heavy hitters: at most total / threshold keys
    a = left.join(marked, key, "left").withColumn("_salt", F.when(F.col("_hot"), salt).otherwise(0)).drop("_hot")
    b = right.join(marked, key, "left").withColumn("_salt", F.explode(F.when(F.col("_hot"), F.sequence(F.lit(0), F.lit(salts - 1))).otherwise(F.array(F.lit(0))))).drop("_hot")
    return a.join(b, [key, "_salt"]).drop("_salt")


def asof_join(reads: DataFrame, versions: DataFrame, key: str, at: str, value: str) -> DataFrame:
    """For every read the newest version at or before it: one union, one ordered pass over each key."""
    r = reads.withColumn("_v", F.lit(None).cast(dict(versions.dtypes)[value])).withColumn("_side", F.lit(1))
    v = versions.select(key, at, F.col(value).alias("_v")).withColumn("_side", F.lit(0))
    both = r.unionByName(v, allowMissingColumns=True)
    w = W.partitionBy(key).orderBy(at, "_side").rowsBetween(W.unboundedPreceding, W.currentRow)
    return both.withColumn(value, F.last("_v", ignorenulls=True).over(w)).where("_side = 1").drop("_v", "_side")


def interval_join(left: DataFrame, right: DataFrame, keys: list[str], lt: str, rt: str, seconds: int) -> DataFrame:
    """Pairs of a key with 0 < right - left <= seconds, by an equi-join on time bins instead of a nested loop."""
    second = lambda c: F.unix_micros(F.col(c).cast("timestamp"))
    span = seconds * 1_000_000
    a = left.withColumn("_t", second(lt)).withColumn("_bin", F.explode(F.array(F.floor(second(lt) / span), F.floor(second(lt) / span) + 1)))
    b = right.withColumn("_u", second(rt)).withColumn("_bin", F.floor(second(rt) / span))
    return a.join(b, [*keys, "_bin"]).where((F.col("_u") > F.col("_t")) & (F.col("_u") - F.col("_t") <= span)).drop("_t", "_u", "_bin")


def draw_by_intervals(draws: DataFrame, weights: DataFrame, outcome: str, weight: str, u: str, bins: int = 64) -> DataFrame:
    """Categorical draws by a range join of uniforms with cumulative intervals, binned on [0, 1)."""
    w = W.orderBy(outcome).rowsBetween(W.unboundedPreceding, W.currentRow)  # weights: one row for each outcome
    total = W.partitionBy()
    t = weights.withColumn("_hi", F.sum(weight).over(w) / F.sum(weight).over(total)).withColumn("_lo", F.coalesce(F.lag("_hi").over(W.orderBy(outcome)), F.lit(0.0)))
    t = t.withColumn("_bin", F.explode(F.sequence(F.floor(F.col("_lo") * bins), F.floor(F.least("_hi", F.lit(1 - 1e-12)) * bins))))
    d = draws.withColumn("_bin", F.floor(F.col(u) * bins))
    return d.join(F.broadcast(t), "_bin").where((F.col(u) >= F.col("_lo")) & (F.col(u) < F.col("_hi"))).select(*draws.columns, outcome)


def top_per_group(df: DataFrame, keys: list[str], order: list[Column], n: int) -> DataFrame:
    return df.withColumn("rank", F.row_number().over(W.partitionBy(*keys).orderBy(*order))).where(F.col("rank") <= n)


def pairs_in_group(df: DataFrame, group: str, item: str, least: int) -> DataFrame:
    """(a, b, n): items together in at least ``least`` groups; distinct items of a group only, each pair once.

    Meant for groups of bounded size, such as the lines of an order.
    """
    d = df.select(group, item).distinct()
    a, b = d.withColumnRenamed(item, "a"), d.withColumnRenamed(item, "b")
    return a.join(b, group).where("a < b").groupBy("a", "b").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= least)


def hash_sample(df: DataFrame, fraction: float, seed: int, *keys: str) -> DataFrame:
    """A sample that is the same after any repartitioning."""
    from latentspark.functions.rng import uniform

    return df.where(uniform(seed, 0, *keys) < fraction)


def changed_keys(new: DataFrame, old: DataFrame) -> DataFrame:
    return new.exceptAll(old)


def count_min(df: DataFrame, key: str, depth: int = 4, width: int = 256) -> DataFrame:
    """(key, n, estimate): exact counts beside those of a count-min sketch; null keys are left out.

    The sketch is depth * width cells whatever the number of keys; sketches of parts add up by cell.
    """
    n = df.where(F.col(key).isNotNull()).groupBy(F.col(key).alias("key")).agg(F.count(F.lit(1)).alias("n"))
    at = n.withColumn("row", F.explode(F.sequence(F.lit(0), F.lit(depth - 1))))
    digits = F.substring(F.md5(F.concat_ws(":", F.col("row").cast("string"), F.col("key").cast("string"))), 1, 8)
    at = at.withColumn("cell", F.conv(digits, 16, 10).cast("long") % width)
    sketch = at.groupBy("row", "cell").agg(F.sum("n").alias("total"))
    return at.join(F.broadcast(sketch), ["row", "cell"]).groupBy("key").agg(F.max("n").alias("n"), F.min("total").alias("estimate"))  # depth * width rows
