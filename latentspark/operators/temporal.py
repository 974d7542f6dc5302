"""Daily user profiles: user-days as documents, priors that carry decayed counts of earlier days.

Our choices where the method leaves them open: history decays geometrically by day; a user's prior for
a topic is a share of the day's global interest plus the user's own decayed counts; an action's prior in
a topic is a base plus decayed topic-action counts.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame, Window as W, functions as F

from latentspark.functions.rng import pick, scaled, uniform


def decayed_past(counts: DataFrame, keys: list[str], decay: float, day: str = "day_idx", n: str = "n", window: int | None = None) -> DataFrame:
    """(keys, day, past): sum over earlier days s of n * decay ** (day - s), for days with counts.

    One ordered pass over each key: days are cut into spans of so many days that decay takes a factor of 10 ** 250, inside a
    span the running sum uses weights decay ** -s from its first day, and of earlier spans only the last can matter to a
    double.  ``window`` keeps only so many days back.
    """
    w = W.partitionBy(*keys).orderBy(day)
    if decay == 0:
        return counts.select(*keys, day, F.lit(0.0).alias("past"))
    frame = w.rangeBetween(W.unboundedPreceding if window is None else -window, -1)
    if decay == 1:
        return counts.select(*keys, day, F.coalesce(F.sum(n).over(frame), F.lit(0)).cast("double").alias("past"))
    grown = F.collect_list(F.struct(F.col(day).alias("s"), F.col(n).alias("n"))).over(frame) if window else None
    if window:
        total = F.aggregate(grown, F.lit(0.0), lambda a, x: a + x["n"] * F.pow(F.lit(decay), F.col(day) - x["s"]))
        return counts.select(*keys, day, total.alias("past"))
    span = max(1, int(250 / -math.log10(decay)))
    power = lambda e: F.pow(F.lit(decay), e.cast("double"))
    nth = F.floor(F.col(day) / span)
    into = F.col(day) - nth * span
    here = F.sum(F.col(n) * power(-into)).over(W.partitionBy(*keys, nth).orderBy(day).rangeBetween(W.unboundedPreceding, -1))
    last = F.sum(F.col(n) * power(span - into)).over(W.partitionBy(*keys).orderBy(nth).rangeBetween(-1, -1))
    return counts.select(*keys, day, ((F.coalesce(here, F.lit(0.0)) + F.coalesce(last, F.lit(0.0))) * power(into)).alias("past"))


def carry(history: DataFrame, today: DataFrame, keys: list[str], decay: float) -> DataFrame:
    """History one day on: (history + today) * decay, kept as one small table for the next day."""
    both = history.select(*keys, "past").unionByName(today.select(*keys, F.col("n").cast("double").alias("past")))
    return both.groupBy(*keys).agg((F.sum("past") * F.lit(decay)).alias("past"))


def init_user_days(events: DataFrame, symbols: list[str], k: int, seed: int = 13) -> DataFrame:
    """(user_id, day_idx, pos, word, z): one row for each action with a first topic."""
    from latentspark.operators.chain import symbol
    from latentspark.sources.tables import day_index

    w = W.partitionBy("user_id", F.to_date("ts")).orderBy("ts", "event_id")
    t = events.select("user_id", day_index(F.col("ts")).alias("day_idx"), (F.row_number().over(w) - 1).alias("pos"), symbol(F.col("event_type"), symbols).alias("word"))
    return t.withColumn("z", F.floor(uniform(seed, 0, "user_id", "day_idx", "pos") * k).cast("int"))


def day_sweep(day: DataFrame, user_past: DataFrame, topic_past: DataFrame, action_past: DataFrame, k: int, n_words: int, epoch: int, seed: int = 13, base: float = 0.1, share: float = 1.0, kappa: float = 1.0, beta: float = 0.01, omega: list[float] | None = None) -> DataFrame:
    """One frozen sweep of a day's actions given decayed histories.

    The document prior of topic t is ``base`` + share * omega_t + the user's past, omega the drawn global interest if
    given, else the smoothed global past; the action prior is ``beta`` + kappa * past of (topic, action).
    """
    def wide(df: DataFrame, key: list[str], value: Column, prefix: str) -> DataFrame:
        cols = [F.coalesce(F.sum(F.when(F.col("topic") == t, value)), F.lit(0.0)).alias(f"{prefix}{t}") for t in range(k)]
        return df.groupBy(*key).agg(*cols) if key else df.agg(*cols)

    counts = day.groupBy("user_id", F.col("z").alias("topic")).agg(F.count(F.lit(1)).alias("n"))
    words = day.groupBy("word", F.col("z").alias("topic")).agg(F.count(F.lit(1)).alias("n"))
    j = day.join(wide(counts, ["user_id"], F.col("n").cast("double"), "d"), "user_id").join(F.broadcast(wide(words, ["word"], F.col("n").cast("double"), "w")), "word")
    j = j.join(wide(user_past, ["user_id"], F.col("past"), "u"), "user_id", "left").join(F.broadcast(wide(action_past, ["word"], F.col("past"), "a")), "word", "left")
    j = j.join(F.broadcast(wide(topic_past, [], F.col("past"), "g"))).join(F.broadcast(wide(words, [], F.col("n").cast("double"), "t"))).join(F.broadcast(wide(action_past, [], F.col("past"), "b")))
    g = sum((F.col(f"g{t}") for t in range(1, k)), F.col("g0"))
    q = []
    for t in range(k):
        own = F.when(F.col("z") == t, 1.0).otherwise(0.0)
        interest = F.lit(omega[t]) if omega else (F.col(f"g{t}") + F.lit(base)) / (g + F.lit(k * base))
        prior = F.lit(base) + F.lit(share) * interest + F.coalesce(f"u{t}", F.lit(0.0))
        action = F.lit(beta) + F.lit(kappa) * F.coalesce(f"a{t}", F.lit(0.0))
        mass = F.lit(n_words * beta) + F.lit(kappa) * F.col(f"b{t}")
        q.append(scaled((F.col(f"d{t}") - own + prior) * (F.col(f"w{t}") - own + action) / (F.col(f"t{t}") - own + mass)))
    return j.select(*[c for c in day.columns if c != "z"], pick(q, uniform(seed, epoch, "user_id", "day_idx", "pos")).alias("z"))


def resample_omega(topic_counts: DataFrame, k: int, gamma: float = 1.0, seed: int = 13, stage: int = 0) -> list[float]:
    """Draw the day's global interest: contributions are reduced by key, one sampler draws, all read.

    ``topic_counts`` is one row for each topic.
    """
    total = np.full(k, gamma)
    for r in topic_counts.collect():
        total[r["topic"]] += r["n"]
    rng = np.random.Generator(np.random.Philox(key=[seed, stage]))
    x = rng.gamma(total)
    return (x / x.sum()).tolist()


def run(events: DataFrame, symbols: list[str], k: int, days: list[int], sweeps: int = 2, decay: float = 0.8, seed: int = 13, cut=None):
    """Day by day: a few sweeps of the day's block, then it is frozen and only counts go on.

    Before every sweep the global interest omega is drawn from the decayed history and the day's counts, and the sweep reads
    it.  Yields (day, assignments, omega).  Earlier days are never read again.
    """
    cut = cut or (lambda df: df.checkpoint())
    all_days = init_user_days(events, symbols, k, seed).persist()
    history = events.sparkSession.createDataFrame([], "kind string, id long, topic int, past double")
    for d in days:
        z = all_days.where(F.col("day_idx") == d)
        past = lambda kind, key: history.where(F.col("kind") == kind).select(F.col("id").alias(key), "topic", "past")  # noqa: B023, E731
        for s in range(sweeps):
            so_far = past("all", "all").select("topic", F.col("past").alias("n")).unionByName(z.groupBy(F.col("z").alias("topic")).agg(F.count(F.lit(1)).cast("double").alias("n")))
            omega = resample_omega(so_far.groupBy("topic").agg(F.sum("n").alias("n")), k, seed=seed, stage=d * 100 + s)
            z = cut(day_sweep(z, past("user", "user_id"), past("all", "all").drop("all"), past("word", "word"), k, len(symbols), d * 100 + s + 1, seed, omega=omega))
        each = F.explode(F.array(*[F.struct(F.lit(kind).alias("kind"), key.cast("long").alias("id")) for kind, key in (("user", F.col("user_id")), ("word", F.col("word")), ("all", F.lit(0)))]))
        today = z.select(each.alias("e"), F.col("z").alias("topic")).groupBy("e.kind", "e.id", "topic").agg(F.count(F.lit(1)).alias("n"))
        history = cut(carry(history, today, ["kind", "id", "topic"], decay))
        yield d, z, omega
    all_days.unpersist()


# --- tree barrier ---------------------------------------------------------------------------------


def barrier_tree(spark, n: int, fanin: int) -> DataFrame:
    """(node, parent, level) of a reduction tree over n workers; the root has no parent."""
    def depth(i: Column) -> Column:
        d = F.lit(0)
        x = i
        levels = 0
        size = 1
        while size < n * fanin:
            size, levels = size * fanin, levels + 1
        for _ in range(levels):
            d = d + F.when(x > 0, 1).otherwise(0)
            x = F.when(x > 0, F.floor((x - 1) / fanin)).otherwise(0)
        return d

    node = F.col("id").cast("int")
    return spark.range(n).select(node.alias("node"), F.when(node > 0, F.floor((node - 1) / fanin).cast("int")).alias("parent"), depth(F.col("id")).cast("int").alias("level"))


def barrier_phases(n: int, fanin: int, arrivals: list[float], hop: float = 1.0) -> list[float]:
    """Times at which each worker leaves a sense-reversing tree barrier: signals go up, the flipped sense comes down."""
    up = list(arrivals)
    for i in range(n - 1, 0, -1):
        p = (i - 1) // fanin
        up[p] = max(up[p], up[i] + hop)
    down = [0.0] * n
    down[0] = up[0]
    for i in range(1, n):
        down[i] = down[(i - 1) // fanin] + hop
    return down


def barrier_reduce(df: DataFrame, value: str, tasks: int = 4) -> float:
    """A sum in Spark's barrier mode: every task adds its part, waits for all, and reads the total."""
    from pyspark import BarrierTaskContext

    def run(rows):
        ctx = BarrierTaskContext.get()
        mine = sum(r[0] for r in rows)
        yield sum(float(x) for x in ctx.allGather(str(mine)))

    return df.select(F.col(value).cast("double")).rdd.map(tuple).repartition(tasks).barrier().mapPartitions(run).collect()[0]  # one number from each task


def assign_users(users: DataFrame, p: int) -> DataFrame:
    """Worker of a user, the same for all days."""
    return users.withColumn("client", F.pmod(F.conv(F.substring(F.md5(F.col("user_id").cast("string")), 1, 8), 16, 10).cast("long"), F.lit(p)).cast("int"))
