"""Owners of keys: smallest hash over servers, and the placements it is compared with.

The owner is a pure function of key and number of servers; no directory is kept.  Adding a server moves
keys only to it, removing one moves only its own.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, functions as F


def _hash(server: Column, key: Column, kind: str) -> Column:
    if kind == "md5":
        return F.md5(F.concat_ws(":", server.cast("string"), key.cast("string")))
    return F.xxhash64(server, key)


def place(key: Column, n_servers: int, kind: str = "md5") -> Column:
    """Server with the smallest hash for the key; ties to the smaller server."""
    each = F.transform(F.sequence(F.lit(0), F.lit(n_servers - 1)), lambda s: F.struct(_hash(s, key, kind).alias("h"), s.alias("s")))
    return F.array_min(each)["s"]


def place_modulo(key: Column, n_servers: int) -> Column:
    return F.pmod(key, F.lit(n_servers)).cast("int")


def place_single(key: Column, n_servers: int) -> Column:
    return F.lit(0)


def ring(n_servers: int, virtual: int) -> Column:
    """Sorted array of (position, server) of a token ring; its size is servers times virtual nodes."""
    nodes = F.flatten(F.transform(F.sequence(F.lit(0), F.lit(n_servers - 1)), lambda s: F.transform(F.sequence(F.lit(0), F.lit(virtual - 1)), lambda v: F.struct(F.md5(F.concat_ws("/", s.cast("string"), v.cast("string"))).alias("h"), s.alias("s")))))
    return F.array_sort(nodes)


def place_ring(keys: DataFrame, n_servers: int, virtual: int = 8) -> DataFrame:
    """Keys go to the next token clockwise, or to the first token past the end."""
    nodes = keys.sparkSession.range(1).select(F.explode(ring(n_servers, virtual)).alias("n")).select(F.col("n.h").alias("h"), F.col("n.s").alias("server"))
    arcs = F.array_sort(F.collect_list(F.struct("h", "server")))
    table = F.broadcast(nodes.agg(arcs.alias("t")))  # servers * virtual entries
    k = keys.select("key", F.md5(F.concat(F.lit("k"), F.col("key").cast("string"))).alias("h")).join(table)
    after = F.filter("t", lambda x: x["h"] >= F.col("h"))
    return k.select("key", F.coalesce(F.get(after, F.lit(0))["server"], F.get("t", F.lit(0))["server"]).alias("server"))


def group_by_server(placed: DataFrame) -> DataFrame:
    return placed.groupBy("server").agg(F.count(F.lit(1)).alias("n_keys"))


def load_bound(k: float, p: int, gamma: float = 0.05, tight: bool = False) -> float:
    """With probability 1 - gamma no server holds more keys."""
    return k / p + math.sqrt((k / 2 if tight else k) * (math.log(p) - math.log(gamma)))


def load_stats(placed: DataFrame, p: int, gamma: float = 0.05) -> DataFrame:
    per = group_by_server(placed)
    total = per.agg(F.sum("n_keys").alias("keys"), F.max("n_keys").alias("largest"))
    k = F.col("keys").cast("double")
    slack = F.lit(math.log(p) - math.log(gamma))
    bound, tight = k / p + F.sqrt(k * slack), k / p + F.sqrt(k / 2 * slack)
    return total.select("keys", F.lit(p).alias("servers"), "largest", F.round(k / p, 4).alias("expected"), F.round(bound, 4).alias("bound"), F.round(tight, 4).alias("tight_bound"), (F.col("largest") <= bound).alias("within"))


def moved_fraction(keys: DataFrame, before: Column, after: Column) -> DataFrame:
    return keys.agg(F.count(F.lit(1)).alias("keys"), F.sum(F.when(before != after, 1).otherwise(0)).alias("moved"))


def traffic_model(k: int, p: int, r: int) -> dict[str, float]:
    """Keys and open connections of the three layouts."""
    return {"single_server_traffic": k * p, "per_server_traffic": k, "per_pair_keys": k / p, "open_all": p, "open_one": 1, "open_r": r}

