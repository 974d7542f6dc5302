"""Placement and schedule queries."""

from __future__ import annotations

from pyspark.sql import functions as F

from latentspark.operators import placement as P, schedule as C
from latentspark.registry import query
from latentspark.sources.tables import load


def keys(spark, sf, table="part", column="p_partkey"):
    return load(spark, sf, table).select(F.col(column).alias("key"))


def min_sql(table: str, column: str, p: int, out: str = "placed") -> str:
    return f"{out} AS (SELECT key, (arg_min(s, md5(s || ':' || key)))::INTEGER AS server FROM (SELECT {column} AS key FROM {table}) CROSS JOIN range(0, {p}) r(s) GROUP BY key)"


@query(f"WITH {min_sql('part', 'p_partkey', 16)} SELECT key, server FROM placed")
def place_minhash(spark, sf):
    return keys(spark, sf).select("key", P.place(F.col("key"), 16).alias("server"))


@query(f"WITH {min_sql('customer', 'c_custkey', 16)} SELECT server, count(*)::BIGINT AS n_keys FROM placed GROUP BY 1")
def place_groups(spark, sf):
    return P.group_by_server(keys(spark, sf, "customer", "c_custkey").select("key", P.place(F.col("key"), 16).alias("server")))


LOADS = " UNION ALL ".join(
    f"SELECT '{t}' AS source, * FROM (WITH {min_sql(t, c, p)}, g AS (SELECT server, count(*) AS n FROM placed GROUP BY 1), s AS (SELECT sum(n)::DOUBLE AS k, max(n) AS m FROM g) SELECT k::BIGINT AS keys, {p} AS servers, m::BIGINT AS largest, round(k / {p}, 4) AS expected, round(k / {p} + sqrt(k * (ln({p}) - ln(5e-2))), 4) AS bound, round(k / {p} + sqrt(k / 2 * (ln({p}) - ln(5e-2))), 4) AS tight_bound, m <= k / {p} + sqrt(k * (ln({p}) - ln(5e-2))) AS within FROM s)"
    for t, c in (("part", "p_partkey"), ("customer", "c_custkey")) for p in (4, 16, 64)
)


@query(LOADS)
def place_load_check(spark, sf):
    out = None
    for t, c in (("part", "p_partkey"), ("customer", "c_custkey")):
        for p in (4, 16, 64):
            row = P.load_stats(keys(spark, sf, t, c).select("key", P.place(F.col("key"), p).alias("server")), p)
            row = row.select(F.lit(t).alias("source"), *row.columns)
            out = row if out is None else out.unionByName(row)
    return out


@query(f"WITH {min_sql('part', 'p_partkey', 16, 'a')}, {min_sql('part', 'p_partkey', 17, 'b')} SELECT count(*)::BIGINT AS keys, (count(*) FILTER (a.server <> b.server))::BIGINT AS moved, (count(*) FILTER (a.server <> b.server AND b.server <> 16))::BIGINT AS strays FROM a JOIN b USING (key)")
def place_moves(spark, sf):
    k = keys(spark, sf)
    a, b = P.place(F.col("key"), 16), P.place(F.col("key"), 17)
    return k.agg(F.count(F.lit(1)).alias("keys"), F.sum(F.when(a != b, 1).otherwise(0)).alias("moved"), F.sum(F.when((a != b) & (b != 16), 1).otherwise(0)).alias("strays"))


@query(f"WITH {min_sql('part', 'p_partkey', 16, 'a')}, {min_sql('part', 'p_partkey', 15, 'b')} SELECT count(*)::BIGINT AS keys, (count(*) FILTER (a.server <> b.server))::BIGINT AS moved, (count(*) FILTER (a.server <> b.server AND a.server <> 15))::BIGINT AS strays FROM a JOIN b USING (key)")
def place_removal(spark, sf):
    """The last server leaves: only its keys move."""
    k = keys(spark, sf)
    a, b = P.place(F.col("key"), 16), P.place(F.col("key"), 15)
    return k.agg(F.count(F.lit(1)).alias("keys"), F.sum(F.when(a != b, 1).otherwise(0)).alias("moved"), F.sum(F.when((a != b) & (a != 15), 1).otherwise(0)).alias("strays"))


@query("SELECT count(*)::BIGINT AS keys, (count(*) FILTER (p_partkey % 16 <> p_partkey % 17))::BIGINT AS moved FROM part")
def place_modulo_moves(spark, sf):
    return P.moved_fraction(keys(spark, sf), P.place_modulo(F.col("key"), 16), P.place_modulo(F.col("key"), 17))


@query("""WITH n AS (SELECT s::INTEGER AS server, md5(s || '/' || v) AS h FROM range(0, 16) a(s), range(0, 8) b(v)), k AS (SELECT p_partkey AS key, md5('k' || p_partkey) AS h FROM part)
SELECT key, coalesce((SELECT arg_min(server, n.h) FROM n WHERE n.h >= k.h), (SELECT arg_min(server, h) FROM n)) AS server FROM k""")
def place_ring(spark, sf):
    return P.place_ring(keys(spark, sf), 16)


@query("SELECT p::INTEGER AS servers, (k * p)::BIGINT AS single_server_traffic, k::BIGINT AS per_server_traffic, round(k / p::DOUBLE, 4) AS per_pair_keys, p::BIGINT AS open_all, 1::BIGINT AS open_one, least(5, p)::BIGINT AS open_r FROM (SELECT count(*) AS k FROM part), (SELECT unnest([4, 16, 64, 150]) AS p)")
def traffic_models(spark, sf):
    k = keys(spark, sf).agg(F.count(F.lit(1)).alias("k")).withColumn("p", F.explode(F.array(*[F.lit(x) for x in (4, 16, 64, 150)])))
    return k.select(F.col("p").alias("servers"), (F.col("k") * F.col("p")).alias("single_server_traffic"), F.col("k").alias("per_server_traffic"), F.round(F.col("k") / F.col("p"), 4).alias("per_pair_keys"), F.col("p").cast("long").alias("open_all"), F.lit(1).cast("long").alias("open_one"), F.least(F.lit(5), "p").cast("long").alias("open_r"))


CIPHER = """WITH RECURSIVE g AS (SELECT c AS client, i AS pos FROM range(0, 8) a(c), range(0, 150) b(i)),
w AS (SELECT client, pos, (pos >> 4)::BIGINT AS l, (pos & 15)::BIGINT AS r, 0 AS step FROM g
  UNION ALL SELECT client, pos, CASE WHEN step % 5 < 4 THEN r ELSE ((l << 4) + r) >> 4 END, CASE WHEN step % 5 < 4 THEN xor(l, ('0x' || substr(md5(client || ':' || (step % 5) || ':' || r), 1, 8))::BIGINT & 15) ELSE ((l << 4) + r) & 15 END, step + 1
  FROM w WHERE NOT (step % 5 = 4 AND (l << 4) + r < 150))
SELECT client::INTEGER AS client, pos::INTEGER AS pos, ((l << 4) + r)::INTEGER AS server FROM w WHERE step % 5 = 4 AND (l << 4) + r < 150"""


@query(CIPHER)
def order_feistel(spark, sf):
    return C.orders(spark, 8, 150, "cipher")


RANKED = "o AS (SELECT client, server, (row_number() OVER (PARTITION BY client ORDER BY md5(client || ':' || server)) - 1)::INTEGER AS pos FROM (SELECT c::INTEGER AS client, s::INTEGER AS server FROM range(0, 150) a(c), range(0, 150) b(s)))"


@query(f"WITH {RANKED} SELECT client, pos, server FROM o")
def order_hash_rank(spark, sf):
    return C.orders(spark, 150, 150)


@query(f"WITH {RANKED} SELECT client, (pos // 5)::INTEGER AS slot, server, (pos % 5)::INTEGER AS rank FROM o")
def sched_slots(spark, sf):
    return C.contact_slots(C.orders(spark, 150, 150), 5)


@query(f"WITH {RANKED}, {min_sql('part', 'p_partkey', 150)}, g AS (SELECT server, count(*) AS n FROM placed GROUP BY 1) SELECT client, (pos // 5)::INTEGER AS slot, coalesce(sum(g.n), 0)::BIGINT AS n_keys FROM o LEFT JOIN g USING (server) GROUP BY ALL")
def sched_volume(spark, sf):
    groups = P.group_by_server(keys(spark, sf).select("key", P.place(F.col("key"), 150).alias("server")))
    return C.slot_volume(C.contact_slots(C.orders(spark, 150, 150), 5), groups)


def eff_sql(source: str, r: int) -> str:
    return f"""SELECT slot, round(avg(least(1, n / {r}::DOUBLE)), 6) AS eff_min, round(avg((n > 0)::INTEGER), 6) AS eff_any, (count(*) FILTER (n = 0))::BIGINT AS idle
FROM (SELECT e.slot, e.server, count(x.client) AS n FROM (SELECT DISTINCT (pos // {r})::INTEGER AS slot, s::INTEGER AS server FROM {source}, range(0, 150) q(s)) e LEFT JOIN {source} x ON x.pos // {r} = e.slot AND x.server = e.server GROUP BY ALL) GROUP BY slot"""


@query(f"WITH {RANKED} {eff_sql('o', 5)}")
def sched_efficiency(spark, sf):
    e = C.measure_efficiency(C.contact_slots(C.orders(spark, 150, 150), 5), 150, 5)
    return e.select("slot", F.round("eff_min", 6).alias("eff_min"), F.round("eff_any", 6).alias("eff_any"), "idle")


COMPARE = f"WITH {RANKED}, f AS (SELECT client, server AS pos, server FROM o), " + ", ".join(f"e{i} AS ({eff_sql(src, r)})" for i, (src, r) in enumerate((("o", 1), ("o", 5), ("o", 150), ("f", 5)))) + " " + " UNION ALL ".join(
    f"SELECT '{name}' AS schedule, {r} AS fanout, count(*)::BIGINT AS slots, round(avg(eff_min), 4) AS eff_min, round(avg(eff_any), 4) AS eff_any FROM e{i}" for i, (name, r) in enumerate((("one", 1), ("fanout", 5), ("none", 150), ("fixed", 5)))
)


@query(COMPARE)
def sched_compare(spark, sf):
    """No schedule, one peer, five peers, and the same fixed order for all."""
    out = None
    for name, r, kind in (("one", 1, "hash_rank"), ("fanout", 5, "hash_rank"), ("none", 150, "hash_rank"), ("fixed", 5, "fixed")):
        e = C.measure_efficiency(C.contact_slots(C.orders(spark, 150, 150, kind), r), 150, r)
        row = e.agg(F.count(F.lit(1)).alias("slots"), F.round(F.avg(F.round("eff_min", 6)), 4).alias("eff_min"), F.round(F.avg(F.round("eff_any", 6)), 4).alias("eff_any")).select(F.lit(name).alias("schedule"), F.lit(r).alias("fanout"), "slots", "eff_min", "eff_any")
        out = row if out is None else out.unionByName(row)
    return out


SCHED = f"WITH {RANKED}, k AS (SELECT count(DISTINCT p_partkey)::DOUBLE AS k FROM part), " + ", ".join(f"e{r} AS ({eff_sql('o', r)})" for r in (1, 2, 5, 10, 150)) + " " + " UNION ALL ".join(
    f"SELECT {r} AS fanout, count(*)::BIGINT AS slots, round(max(k) / 150 * {r} * sum(1 / eff_any), 4) AS work, round(max(k) / 150 * {r} * sum(1 / eff_any) * (1 + 1e-2 * ({r} - 1)), 4) AS modelled_time FROM e{r}, k" for r in (1, 2, 5, 10, 150)
)


@query(SCHED)
def w_schedule(spark, sf):
    """Schedule experiment over 150 clients.

    ``work`` is keys moved over the share of servers in use; ``modelled_time`` lets every further open
    connection cost a hundredth of the throughput, which is an assumption of ours.
    """
    k = keys(spark, sf).agg(F.count_distinct("key").cast("double").alias("k"))
    out = None
    for r in (1, 2, 5, 10, 150):
        e = C.measure_efficiency(C.contact_slots(C.orders(spark, 150, 150), r), 150, r).withColumn("eff_any", F.round("eff_any", 6))
        row = e.join(F.broadcast(k)).agg(F.count(F.lit(1)).alias("slots"), F.round(F.max("k") / 150 * r * F.sum(1 / F.col("eff_any")), 4).alias("work"), F.round(F.max("k") / 150 * r * F.sum(1 / F.col("eff_any")) * F.lit(1 + 0.01 * (r - 1)), 4).alias("modelled_time")).select(F.lit(r).alias("fanout"), "slots", "work", "modelled_time")
        out = row if out is None else out.unionByName(row)
    return out


@query(f"WITH {RANKED} SELECT (pos // 5)::INTEGER AS slot, count(*)::BIGINT AS connections, count(DISTINCT server)::BIGINT AS busy, (150 - count(DISTINCT server))::BIGINT AS idle FROM o GROUP BY 1")
def sched_connections(spark, sf):
    s = C.contact_slots(C.orders(spark, 150, 150), 5)
    return s.groupBy("slot").agg(F.count(F.lit(1)).alias("connections"), F.count_distinct("server").alias("busy")).withColumn("idle", 150 - F.col("busy"))


@query("""WITH RECURSIVE t AS (SELECT r, 0 AS i, 1e0 AS x FROM range(1, 6) a(r) UNION ALL SELECT r, i + 1, x * r / (i + 1) FROM t WHERE i < r)
SELECT r::INTEGER AS r, round(1 - exp(-r) * sum((1 - i / r::DOUBLE) * x), 6) AS lower_sum, round(1 - exp(-r) * max(x) FILTER (i = r), 6) AS lower, round(1 - exp(-r), 6) AS upper FROM t GROUP BY r""")
def lemma_bounds(spark, sf):
    return C.efficiency_bounds(spark, 5)


@query("SELECT p::INTEGER AS servers, r::INTEGER AS r, round(exp(p * r * ln(1 - 1 / p::DOUBLE)), 6) AS idle, round(exp(-r), 6) AS limit_ FROM (SELECT unnest([10, 100, 1000]) AS p), range(1, 6) b(r)")
def sched_idle(spark, sf):
    g = spark.range(1, 6).select(F.col("id").cast("int").alias("r")).withColumn("servers", F.explode(F.array(*[F.lit(x) for x in (10, 100, 1000)])))
    return g.select("servers", "r", F.round(F.pow(1 - 1 / F.col("servers"), F.col("servers") * F.col("r")), 6).alias("idle"), F.round(F.exp(-F.col("r")), 6).alias("limit_"))


@query("""WITH m AS (SELECT (l_orderkey % 8)::INTEGER AS client, (l_partkey % 8)::INTEGER AS server, 16 + l_linenumber AS bytes, l_orderkey * 10000000 + l_linenumber * 1000000 + l_partkey AS seq FROM lineitem),
r AS (SELECT *, coalesce(sum(bytes) OVER (PARTITION BY client, server ORDER BY seq, bytes ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before FROM m)
SELECT client, server, (before // 1400)::BIGINT AS packet, count(*)::BIGINT AS n_rows, sum(bytes)::BIGINT AS bytes FROM r GROUP BY ALL""")
def pack_counts(spark, sf):
    li = load(spark, sf, "lineitem")
    m = li.select((F.col("l_orderkey") % 8).cast("int").alias("client"), (F.col("l_partkey") % 8).cast("int").alias("server"), (16 + F.col("l_linenumber")).alias("bytes"), (F.col("l_orderkey") * 10000000 + F.col("l_linenumber") * 1000000 + F.col("l_partkey")).alias("seq"))
    return C.pack_messages(m, 1400)


@query("SELECT c::INTEGER AS client, s::INTEGER AS server FROM range(0, 16) a(c), range(0, 16) b(s)")
def range_grid(spark, sf):
    return C.grid(spark, 16, 16).select("client", F.col("pos").alias("server"))
