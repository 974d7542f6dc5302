"""Contact schedules: each client walks the servers in a private order, ``fanout`` at a time."""

from __future__ import annotations

import hashlib
import math

import numpy as np
from pyspark.sql import Column, DataFrame, Window as W, functions as F


def _bits(p: int) -> int:
    b = max(2, (p - 1).bit_length())
    return b + b % 2


def _round_value(client: Column, r: int, x: Column, mask: int) -> Column:
    digits = F.substring(F.md5(F.concat_ws(":", client.cast("string"), F.lit(str(r)), x.cast("string"))), 1, 8)
    return F.conv(digits, 16, 10).cast("long").bitwiseAND(F.lit(mask))


def _encrypt(client: Column, v: Column, p: int, rounds: int) -> Column:
    half = _bits(p) // 2
    mask = (1 << half) - 1
    state = F.struct(F.shiftright(v, half).alias("l"), v.bitwiseAND(F.lit(mask)).alias("r"))
    step = lambda s, r: F.struct(s["r"].alias("l"), s["l"].bitwiseXOR(F.conv(F.substring(F.md5(F.concat_ws(":", client.cast("string"), r.cast("string"), s["r"].cast("string"))), 1, 8), 16, 10).cast("long").bitwiseAND(F.lit(mask))).alias("r"))
    return F.aggregate(F.sequence(F.lit(0), F.lit(rounds - 1)), state, step, lambda s: F.shiftleft(s["l"], half) + s["r"])


def contact_order(client: Column, i: Column, p: int, rounds: int = 4) -> Column:
    """The server at position i of the client's order: a keyed block cipher walked until it falls below p.

    The cipher permutes a domain below 4p.  A walk leaves the places from p on after as many steps as there are such places,
    at the latest; once it is inside, a step costs one comparison.
    """
    if p == 1:
        return F.lit(0).cast("long")
    start = _encrypt(client, i.cast("long"), p, rounds)
    return F.aggregate(F.sequence(F.lit(1), F.lit(max(1, (1 << _bits(p)) - p))), start, lambda v, _: F.when(v < p, v).otherwise(_encrypt(client, v, p, rounds)))


def contact_order_numpy(client: int, p: int, rounds: int = 4) -> list[int]:
    """Reference on the driver."""
    half = _bits(p) // 2
    mask = (1 << half) - 1

    def enc(v: int) -> int:
        left, right = v >> half, v & mask
        for r in range(rounds):
            left, right = right, left ^ (int(hashlib.md5(f"{client}:{r}:{right}".encode()).hexdigest()[:8], 16) & mask)
        return (left << half) + right

    out = []
    for i in range(p):
        v = i if p > 1 else 0
        while p > 1:
            v = enc(v)
            if v < p:
                break
        out.append(v)
    return out


def grid(spark, clients: int, p: int) -> DataFrame:
    """(client, pos) for all clients and positions."""
    return spark.range(clients * p).select(F.floor(F.col("id") / p).cast("int").alias("client"), (F.col("id") % p).cast("int").alias("pos"))


def orders(spark, clients: int, p: int, kind: str = "hash_rank", rounds: int = 4) -> DataFrame:
    """(client, pos, server)."""
    g = grid(spark, clients, p)
    if kind == "cipher":
        return g.select("client", "pos", contact_order(F.col("client"), F.col("pos"), p, rounds).cast("int").alias("server"))
    if kind == "fixed":
        return g.select("client", "pos", F.col("pos").alias("server"))
    key = F.md5(F.concat_ws(":", F.col("client").cast("string"), F.col("pos").cast("string")))
    place = F.row_number().over(W.partitionBy("client").orderBy(key)) - 1
    return g.select("client", place.cast("int").alias("at"), F.col("pos").alias("server")).withColumnRenamed("at", "pos")


def contact_slots(order: DataFrame, fanout: int) -> DataFrame:
    return order.select("client", F.floor(F.col("pos") / fanout).cast("int").alias("slot"), "server", (F.col("pos") % fanout).cast("int").alias("rank"))


def measure_efficiency(slots: DataFrame, p: int, fanout: int) -> DataFrame:
    """(slot, servers, idle, eff_min, eff_any): over all servers of each full slot."""
    got = slots.groupBy("slot", "server").agg(F.count(F.lit(1)).alias("incoming"))
    every = slots.select("slot").distinct().withColumn("server", F.explode(F.sequence(F.lit(0), F.lit(p - 1))))
    j = every.join(got, ["slot", "server"], "left").fillna(0, ["incoming"])
    return j.groupBy("slot").agg(
        F.count(F.lit(1)).alias("servers"), F.sum(F.when(F.col("incoming") == 0, 1).otherwise(0)).alias("idle"),
        F.avg(F.least(F.lit(1.0), F.col("incoming") / fanout)).alias("eff_min"), F.avg(F.when(F.col("incoming") > 0, 1.0).otherwise(0.0)).alias("eff_any"),
    )


def efficiency_bounds(spark, r_max: int) -> DataFrame:
    """Limits of the useful share of bandwidth for 1..r_max connections: the summed form, its closed form, and the upper bound."""
    terms = spark.range(1, r_max + 1).select(F.col("id").cast("int").alias("r")).withColumn("i", F.explode(F.sequence(F.lit(0), F.col("r"))))
    t = (1 - F.col("i") / F.col("r")) * F.pow(F.col("r").cast("double"), F.col("i")) / F.factorial("i")
    s = terms.groupBy("r").agg(F.sum(t).alias("s"))
    r = F.col("r")
    closed = 1 - F.exp(-r) * F.pow(r.cast("double"), r) / F.factorial(r)
    return s.select("r", F.round(1 - F.exp(-r) * F.col("s"), 6).alias("lower_sum"), F.round(closed, 6).alias("lower"), F.round(1 - F.exp(-r), 6).alias("upper"))


def max_flow_efficiency(slots: np.ndarray, p: int, fanout: int) -> float:
    """Best use of one slot: every server can take the fraction 1/fanout of each of its callers, callers split freely.

    ``slots``: (client, server) pairs.  Solved as a flow by augmenting paths; reference for small p.
    """
    unit = fanout
    adjacent: dict[int, list[int]] = {}
    for c, s in slots.tolist():
        adjacent.setdefault(c, []).append(s)
    used: dict[tuple[int, int], int] = {}
    into = [0] * p
    total = 0
    for c in adjacent:
        for _ in range(unit):
            seen, stack, came = {("c", c)}, [("c", c)], {}
            end = None
            while stack and end is None:
                kind, v = node = stack.pop()
                if kind == "c":
                    for s in adjacent[v]:
                        if ("s", s) not in seen:
                            seen.add(("s", s))
                            came["s", s] = node
                            stack.append(("s", s))
                else:
                    if into[v] < unit:
                        end = node
                        break
                    for (d, s), n in used.items():
                        if s == v and n > 0 and ("c", d) not in seen:
                            seen.add(("c", d))
                            came["c", d] = node
                            stack.append(("c", d))
            if end is None:
                break
            into[end[1]] += 1
            node = end
            while node in came:
                before = came[node]
                if node[0] == "s":
                    used[before[1], node[1]] = used.get((before[1], node[1]), 0) + 1
                else:
                    used[node[1], before[1]] -= 1
                node = before
            total += 1
    return total / (unit * p)


def idle_probability(p: int, r: int) -> tuple[float, float]:
    return (1 - 1 / p) ** (p * r), math.exp(-r)


def slot_volume(slots: DataFrame, groups: DataFrame) -> DataFrame:
    """(client, slot, n_keys) shipped when a slot sends all keys of its servers together."""
    return slots.join(F.broadcast(groups), "server", "left").groupBy("client", "slot").agg(F.coalesce(F.sum("n_keys"), F.lit(0)).alias("n_keys"))  # groups: one row for each server


def pack_messages(sent: DataFrame, max_bytes: int, width: str = "bytes", by: tuple[str, ...] = ("client", "server"), order: str = "seq") -> DataFrame:
    """Messages of one pair packed in order into packets of at most about ``max_bytes``."""
    run = F.sum(width).over(W.partitionBy(*by).orderBy(order).rowsBetween(W.unboundedPreceding, -1))
    packet = F.floor(F.coalesce(run, F.lit(0)) / max_bytes)
    return sent.withColumn("packet", packet.cast("long")).groupBy(*by, "packet").agg(F.count(F.lit(1)).alias("n_rows"), F.sum(width).alias("bytes"))


def fetch_settings(fanout: int) -> dict[str, str]:
    """Spark settings that hold a shuffle reader to about ``fanout`` peers at a time."""
    return {"spark.reducer.maxReqsInFlight": str(fanout), "spark.reducer.maxBlocksInFlightPerAddress": str(max(1, 100 // fanout))}
