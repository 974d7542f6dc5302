"""Replica synchronisation by group differences, and the baselines that it is compared with.

State is two tables, ``master(key, val)`` and ``replica(client, key, cur, base, inflight)``.  A push
sends ``cur - base`` of replicas with nothing in flight, the key's owner adds what arrives, and a reply
moves a replica by the master's change without losing edits made meanwhile.  Every step is one
projection or one aggregation by key; the single reducer of a key is its only writer.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window as W, functions as F

from latentspark.operators.groups import Group, additive


def open_replicas(master: DataFrame, needed: DataFrame) -> DataFrame:
    """Replicas of the keys that each client needs (client, key): local = base = master."""
    return needed.join(master, "key").select("client", "key", F.col("val").alias("cur"), F.col("val").alias("base"), F.lit(False).alias("inflight"))


def extend_master(master: DataFrame, keys: DataFrame, group: Group | None = None) -> DataFrame:
    """Master with the keys that it has not had yet, at the neutral element."""
    g = group or additive()
    fresh = keys.select("key").distinct().join(master, "key", "left_anti")
    return master.select("key", "val").unionByName(fresh.select("key", g.zero().alias("val")))


def edit(replica: DataFrame, updates: DataFrame, group: Group | None = None) -> DataFrame:
    """Local edits (client, key, amount) applied to ``cur``."""
    g = group or additive()
    e = updates.groupBy("client", "key").agg(g.total(F.col("amount")).alias("e"))
    return replica.join(e, ["client", "key"], "left").select("client", "key", g.plus(F.col("cur"), F.coalesce("e", g.zero())).alias("cur"), "base", "inflight")


def push_deltas(replica: DataFrame, group: Group | None = None, skip_zero: bool = True, cap: int | None = None) -> DataFrame:
    """The replica table with the difference each row sends now (null: none).

    ``cap`` limits a client's outstanding keys; larger differences go first, ties by key.
    """
    g = group or additive()
    due = ~F.col("inflight") & ((F.col("cur") != F.col("base")) if skip_zero else F.lit(True))
    out = replica.withColumn("delta", F.when(due, g.minus(F.col("cur"), F.col("base"))))
    if cap is None:
        return out
    place = F.row_number().over(W.partitionBy("client").orderBy(F.col("inflight").desc(), F.abs("delta").desc_nulls_last(), "key"))
    return out.withColumn("_place", place).withColumn("delta", F.when(F.col("_place") <= cap, F.col("delta"))).drop("_place")


def messages(pushed: DataFrame) -> DataFrame:
    return pushed.where(F.col("delta").isNotNull()).select("client", "key", "delta")


def commit(pushed: DataFrame) -> DataFrame:
    """Replicas after sending: what was sent is the new base and is in flight."""
    sent = F.col("delta").isNotNull()
    return pushed.select("client", "key", "cur", F.when(sent, F.col("cur")).otherwise(F.col("base")).alias("base"), (F.col("inflight") | sent).alias("inflight"))


def apply_merged(master: DataFrame, sent: DataFrame, group: Group | None = None) -> DataFrame:
    """Master after all messages of a batch, merged by key before the shuffle."""
    g = group or additive()
    d = sent.groupBy("key").agg(g.total(F.col("delta")).alias("d"))
    return master.join(d, "key", "left").select("key", g.plus(F.col("val"), F.coalesce("d", g.zero())).alias("val"))


def apply_serial(master: DataFrame, sent: DataFrame) -> DataFrame:
    """Replies (client, key, seq, new) when a key's owner takes additive messages one by one: each sees those before it."""
    run = F.sum("delta").over(W.partitionBy("key").orderBy("seq").rowsBetween(W.unboundedPreceding, W.currentRow))
    return sent.join(master, "key").select("client", "key", "seq", (F.col("val") + run).alias("new"))


def replies(master: DataFrame, sent: DataFrame, replica: DataFrame, scope: str = "sender") -> DataFrame:
    """(client, key, new): to the senders, or to every client that holds a changed key."""
    if scope == "sender":
        return sent.select("client", "key").distinct().join(master, "key").select("client", "key", F.col("val").alias("new"))
    changed = sent.select("key").distinct().join(master, "key")
    return replica.select("client", "key").join(changed, "key").select("client", "key", F.col("val").alias("new"))


def absorb_master(replica: DataFrame, reply: DataFrame, group: Group | None = None, senders: DataFrame | None = None) -> DataFrame:
    """cur moves by new - base, base becomes new, the flag clears (only for ``senders`` if given)."""
    g = group or additive()
    j = replica.join(reply, ["client", "key"], "left")
    got = F.col("new").isNotNull()
    cleared = got
    if senders is not None:
        j = j.join(senders.select("client", "key").distinct().withColumn("_mine", F.lit(True)), ["client", "key"], "left")
        cleared = got & F.col("_mine")
    cur = F.when(got, g.plus(F.col("cur"), g.minus(F.col("new"), F.col("base")))).otherwise(F.col("cur"))
    return j.select("client", "key", cur.alias("cur"), F.when(got, F.col("new")).otherwise(F.col("base")).alias("base"), (F.col("inflight") & ~F.coalesce(cleared, F.lit(False))).alias("inflight"))


def sync_round(master: DataFrame, replica: DataFrame, updates: DataFrame, group: Group | None = None, scope: str = "sender", cap: int | None = None) -> tuple[DataFrame, DataFrame]:
    """Edits, one push, merged apply and absorb."""
    pushed = push_deltas(edit(replica, updates, group), group, cap=cap)
    sent = messages(pushed)
    new = apply_merged(master, sent, group)
    back = replies(new, sent, replica, scope)
    return new, absorb_master(commit(pushed), back, group)


def run_sync(master: DataFrame, replica: DataFrame, updates: DataFrame, rounds: int, group: Group | None = None, scope: str = "sender", cap: int | None = None, cut=None):
    """Rounds over updates (round, client, key, amount); ``cut`` ends lineage between rounds."""
    for r in range(rounds):
        master, replica = sync_round(master, replica, updates.where(F.col("round") == r), group, scope, cap)
        if cut is not None:
            master, replica = cut(master), cut(replica)
    return master, replica


def quiesce(master: DataFrame, replica: DataFrame, group: Group | None = None, in_flight: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """Drain: what is under way (client, key, delta) arrives, what is still local is pushed, and all read back; then every replica equals the master."""
    sent = messages(push_deltas(replica.withColumn("inflight", F.lit(False)), group))
    if in_flight is not None:  # its differences are in ``base`` already, so no push holds them
        sent = sent.unionByName(in_flight.select("client", "key", "delta"))
    new = apply_merged(master, sent, group)
    settled = replica.select("client", "key").join(new, "key").select("client", "key", F.col("val").alias("cur"), F.col("val").alias("base"), F.lit(False).alias("inflight"))
    return new, settled


def conservation(master: DataFrame, replica: DataFrame, in_flight: DataFrame) -> DataFrame:
    """(key, total): master + sum of local gaps + undelivered differences."""
    parts = master.select("key", F.col("val").alias("x")).unionByName(replica.select("key", (F.col("cur") - F.col("base")).alias("x"))).unionByName(in_flight.select("key", F.col("delta").alias("x")))
    return parts.groupBy("key").agg(F.sum("x").alias("total"))


# --- hierarchy, merging, delay ----------------------------------------------------------------------


def hier_apply(sent: DataFrame, topology: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Differences merged in each rack before they cross: (rack, key, delta) and then (key, delta)."""
    racks = sent.join(F.broadcast(topology), "client").groupBy("rack", "key").agg(F.sum("delta").alias("delta"))  # topology: one row for each client
    return racks, racks.groupBy("key").agg(F.sum("delta").alias("delta"))


def merge_messages(sent: DataFrame, *by: str) -> DataFrame:
    return sent.groupBy(*by).agg(F.sum("delta").alias("delta"), F.count(F.lit(1)).alias("merged"))


def delayed_trace(updates: DataFrame, delay: int) -> DataFrame:
    """(key, round, pushed, applied, lag): client edits go on while replies are ``delay`` rounds away.

    What is pushed in round r reaches the master in round r + delay; the lag is what a reader of the
    master misses.
    """
    p = updates.groupBy("key", "round").agg(F.sum("amount").alias("pushed"))
    a = p.select("key", (F.col("round") + delay).alias("round"), F.col("pushed").alias("arrived"))
    both = p.join(a, ["key", "round"], "full").fillna(0.0, ["pushed", "arrived"])
    w = W.partitionBy("key").orderBy("round").rowsBetween(W.unboundedPreceding, W.currentRow)
    return both.select("key", "round", F.sum("pushed").over(w).alias("pushed"), F.sum("arrived").over(w).alias("applied")).withColumn("lag", F.col("pushed") - F.col("applied"))


# --- baselines ------------------------------------------------------------------------------------


def locked_trace(updates: DataFrame, threads: int = 1) -> DataFrame:
    """The lock-based store: updates (seq, client, key, amount) of a key wait for one another.

    ``ahead`` counts requests for the same key that arrived before within one window of ``threads``
    requests; each costs one failed attempt.  ``val`` is what the writer stores.
    """
    slot = F.floor((F.col("seq") - 1) / threads)
    before = F.row_number().over(W.partitionBy("key", slot).orderBy("seq")) - 1
    val = F.sum("amount").over(W.partitionBy("key").orderBy("seq").rowsBetween(W.unboundedPreceding, W.currentRow))
    return updates.select("seq", "client", "key", before.cast("long").alias("ahead"), val.alias("val"))


def locked_cost(trace: DataFrame, rtt: float = 1.0, threads: int = 1) -> DataFrame:
    """Modelled cost: four round trips for every record and one for each failed attempt, over parallel threads."""
    return trace.agg(
        F.count(F.lit(1)).alias("records"), F.sum("ahead").alias("retries"), (4 * F.count(F.lit(1)) + F.sum("ahead")).alias("round_trips"),
        F.round((4 * F.count(F.lit(1)) + F.sum("ahead")) * F.lit(rtt) / threads, 3).alias("cost"),
    )


def sync_cost(sent: DataFrame, rtt: float = 1.0, outstanding: int = 100, scope: str = "sender") -> DataFrame:
    """Modelled cost of a delta pass: one push and one reply for each message, ``outstanding`` at a time for each client."""
    per = sent.groupBy("client").agg(F.count(F.lit(1)).alias("m"))
    return per.agg(F.sum("m").alias("records"), F.sum("m").alias("round_trips"), F.round(F.max(F.ceil(F.col("m") / outstanding)) * F.lit(rtt), 3).alias("cost"))


def bytes_sent(pushed: DataFrame, value_bytes: int = 8, key_bytes: int = 8) -> DataFrame:
    """Modelled bytes when every replica pushes its value, or only the differences that are not zero."""
    return pushed.agg(
        (F.count(F.lit(1)) * (value_bytes + key_bytes)).alias("value_bytes"), (F.count("delta") * (value_bytes + key_bytes)).alias("delta_bytes"),
    )


def pooled(replica: DataFrame, master: DataFrame, strength: float) -> DataFrame:
    """Copies tied by a common prior instead of equality: each is pulled part of the way to the master."""
    return replica.join(master, "key").select("client", "key", (F.col("cur") + F.lit(strength) * (F.col("val") - F.col("cur"))).alias("cur"))


def staleness(replica: DataFrame, truth: DataFrame) -> DataFrame:
    """Gap between replicas and the true values (key, val): mean, largest and 95th percentile."""
    gap = replica.join(truth, "key").select(F.abs(F.col("val") - F.col("cur")).alias("g"))
    return gap.agg(F.count(F.lit(1)).alias("replicas"), F.round(F.avg("g"), 6).alias("mean_gap"), F.max("g").alias("max_gap"), F.expr("percentile(g, 0.95)").alias("p95_gap"))


def owners(sent: DataFrame, n_owners: int) -> DataFrame:
    """(key, owners): distinct reducers that write a key when differences are grouped by key."""
    owner = F.pmod(F.hash("key"), F.lit(n_owners))
    return sent.groupBy("key").agg(F.count_distinct(owner).alias("owners"))
