"""Replica synchronisation queries on updates taken from lineitem: client = order mod 8, key = part."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window as W, functions as F

from latentspark.operators import groups as G, sync as S
from latentspark.registry import query
from latentspark.sources.tables import load

UPD = """
upd AS (SELECT row_number() OVER (ORDER BY l_shipdate, l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice) AS seq, (l_orderkey % 8)::INTEGER AS client, l_partkey AS key, l_quantity AS amount, (l_linenumber % 2)::INTEGER AS round, 1 + l_discount AS factor FROM lineitem),
edits AS (SELECT client, key, sum(amount) AS e, sum(amount) FILTER (round = 0) AS e0, sum(amount) FILTER (round = 1) AS e1 FROM upd GROUP BY ALL)"""


def updates(spark, sf, ordered: bool = False) -> DataFrame:
    li = load(spark, sf, "lineitem").select("l_orderkey", "l_partkey", "l_linenumber", "l_quantity", "l_discount", "l_shipdate", "l_suppkey", "l_extendedprice")
    out = li.select(
        (F.col("l_orderkey") % 8).cast("int").alias("client"), F.col("l_partkey").alias("key"), F.col("l_quantity").alias("amount"), (F.col("l_linenumber") % 2).cast("int").alias("round"),
        (1 + F.col("l_discount")).alias("factor"), "l_shipdate", "l_orderkey", "l_linenumber", "l_suppkey", "l_extendedprice",
    )
    if ordered:  # the arrival order is global; days are ordered apart and offset by a running count of days
        day = out.groupBy("l_shipdate").agg(F.count(F.lit(1)).alias("_k"))
        day = day.select("l_shipdate", F.coalesce(F.sum("_k").over(W.orderBy("l_shipdate").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("_before"))
        out = out.join(day, "l_shipdate").withColumn("seq", F.col("_before") + F.row_number().over(W.partitionBy("l_shipdate").orderBy("l_orderkey", "l_linenumber", "key", "l_suppkey", "l_extendedprice")))
    return out


def setup(spark, sf):
    u = updates(spark, sf)
    master = load(spark, sf, "part").select(F.col("p_partkey").alias("key"), F.lit(0.0).alias("val"))
    return u, master, S.open_replicas(master, u.select("client", "key").distinct())


@query(f"WITH {UPD} SELECT DISTINCT client, key, 0e0 AS cur, 0e0 AS base, false AS inflight FROM upd SEMI JOIN part ON key = p_partkey")
def sync_open(spark, sf):
    return setup(spark, sf)[2]


@query(f"WITH {UPD} SELECT client, key, e0 AS delta FROM edits WHERE e0 <> 0")
def sync_push(spark, sf):
    u, _, r = setup(spark, sf)
    return S.messages(S.push_deltas(S.edit(r, u.where("round = 0"))))


@query(f"WITH {UPD} SELECT seq::BIGINT AS seq, client, key, sum(amount) OVER (PARTITION BY key ORDER BY seq) AS new FROM upd")
def sync_apply_serial(spark, sf):
    u = updates(spark, sf, ordered=True)
    master = load(spark, sf, "part").select(F.col("p_partkey").alias("key"), F.lit(0.0).alias("val"))
    return S.apply_serial(master, u.select("seq", "client", "key", F.col("amount").alias("delta"))).select("seq", "client", "key", "new")


@query(f"WITH {UPD} SELECT p_partkey AS key, coalesce(sum(amount), 0) AS val FROM part LEFT JOIN upd ON key = p_partkey GROUP BY 1")
def sync_apply_merged(spark, sf):
    u, m, r = setup(spark, sf)
    return S.apply_merged(m, S.messages(S.push_deltas(S.edit(r, u))))


ABSORB = f"""WITH {UPD}, m AS (SELECT key, sum(e0) AS val FROM edits GROUP BY key)
SELECT client, key, m.val + coalesce(e1, 0) AS cur, m.val AS base, false AS inflight FROM edits JOIN m USING (key) WHERE e0 IS NOT NULL
UNION ALL SELECT client, key, e1, 0, false FROM edits WHERE e0 IS NULL"""


@query(ABSORB)
def sync_absorb(spark, sf):
    """Edits of round 1 happen while round 0 is in flight; the reply must keep them."""
    u, m, r = setup(spark, sf)
    pushed = S.push_deltas(S.edit(r, u.where("round = 0")))
    during = S.edit(S.commit(pushed), u.where("round = 1"))
    sent = S.messages(pushed)
    return S.absorb_master(during, S.replies(S.apply_merged(m, sent), sent, r))


@query(f"""WITH {UPD}, m1 AS (SELECT key, sum(e0) AS v FROM edits GROUP BY key), m2 AS (SELECT key, sum(e) AS v FROM edits GROUP BY key),
s AS (SELECT client, edits.key, e0 IS NOT NULL AS first, e1 IS NOT NULL AS second, coalesce(m1.v, 0) AS v1, m2.v AS v2 FROM edits LEFT JOIN m1 USING (key) JOIN m2 USING (key))
SELECT client, key, CASE WHEN second THEN v2 WHEN first THEN v1 ELSE 0 END AS cur, CASE WHEN second THEN v2 WHEN first THEN v1 ELSE 0 END AS base, false AS inflight FROM s""")
def sync_two_rounds(spark, sf):
    u, m, r = setup(spark, sf)
    return S.run_sync(m, r, u, 2)[1]


@query(f"WITH {UPD} SELECT p_partkey AS key, round(coalesce(exp(sum(ln(factor))), 1), 6) AS val FROM part LEFT JOIN upd ON key = p_partkey GROUP BY 1")
def sync_multiplicative(spark, sf):
    u = updates(spark, sf).withColumn("amount", F.col("factor"))
    g = G.multiplicative()
    m = load(spark, sf, "part").select(F.col("p_partkey").alias("key"), F.lit(1.0).alias("val"))
    r = S.open_replicas(m, u.select("client", "key").distinct())
    return S.apply_merged(m, S.messages(S.push_deltas(S.edit(r, u, g), g)), g).select("key", F.round("val", 6).alias("val"))


@query("SELECT l_partkey AS key, count(*)::DOUBLE AS n, round(sum(l_quantity), 4) AS s0, round(sum(l_discount), 4) AS s1, round(sum(l_quantity * l_quantity), 4) AS ss0, round(sum(l_discount * l_discount), 4) AS ss1 FROM lineitem GROUP BY 1")
def sync_vector(spark, sf):
    """Sufficient statistics of two coordinates travel as one flat vector."""
    li = load(spark, sf, "lineitem")
    x = F.array(F.lit(1.0), F.col("l_quantity"), F.col("l_discount"), F.col("l_quantity") * F.col("l_quantity"), F.col("l_discount") * F.col("l_discount"))
    t = li.select(F.col("l_partkey").alias("key"), x.alias("x")).groupBy("key").agg(G.statistics(2).total(F.col("x")).alias("v"))
    return t.select("key", F.get("v", F.lit(0)).alias("n"), *[F.round(F.get("v", F.lit(i + 1)), 4).alias(c) for i, c in enumerate(("s0", "s1", "ss0", "ss1"))])


@query("""WITH a AS (SELECT l_partkey AS key, l_returnflag AS c, count(*) FILTER (l_linenumber < 3) AS x, count(*) AS y FROM lineitem GROUP BY ALL)
SELECT key, c, (y - x)::BIGINT AS delta FROM a WHERE y <> x""")
def sync_sparse_diff(spark, sf):
    li = load(spark, sf, "lineitem")
    as_map = lambda df: df.groupBy("l_partkey", "l_returnflag").agg(F.count(F.lit(1)).alias("n")).groupBy("l_partkey").agg(F.map_from_entries(F.collect_list(F.struct("l_returnflag", "n"))).alias("m"))
    cur, base = as_map(li), as_map(li.where("l_linenumber < 3")).withColumnRenamed("m", "b")
    empty = F.expr("map_from_arrays(array(), array())").cast("map<string,bigint>")
    d = cur.join(base, "l_partkey", "left").select(F.col("l_partkey").alias("key"), G.sparse_diff(F.col("m"), F.coalesce("b", empty)).alias("d"))
    return d.select("key", F.explode("d").alias("c", "delta"))


@query(f"WITH {UPD}, r AS (SELECT *, row_number() OVER (PARTITION BY client ORDER BY abs(e) DESC, key) AS p FROM edits WHERE e <> 0) SELECT client, key, e AS delta FROM r WHERE p <= 100")
def sync_token_cap(spark, sf):
    u, _, r = setup(spark, sf)
    return S.messages(S.push_deltas(S.edit(r, u), cap=100))


@query(f"WITH {UPD}, m AS (SELECT key, sum(e0) AS v FROM edits GROUP BY key HAVING count(e0) > 0) SELECT client, key, v AS new FROM edits JOIN m USING (key)")
def sync_reply_all(spark, sf):
    u, m, r = setup(spark, sf)
    sent = S.messages(S.push_deltas(S.edit(r, u.where("round = 0"))))
    return S.replies(S.apply_merged(m, sent), sent, r, "all")


HIER = "SELECT c.c_nationkey AS client, n_regionkey AS rack, o_orderpriority AS key, o_totalprice AS delta FROM orders JOIN customer c ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey"


def nation_messages(spark, sf) -> DataFrame:
    o, c = load(spark, sf, "orders"), load(spark, sf, "customer")
    return o.join(c, F.col("o_custkey") == F.col("c_custkey")).select(F.col("c_nationkey").alias("client"), F.col("o_orderpriority").alias("key"), F.col("o_totalprice").alias("delta"))


def topology(spark, sf) -> DataFrame:
    return load(spark, sf, "nation").select(F.col("n_nationkey").alias("client"), F.col("n_regionkey").alias("rack"))


@query(f"WITH m AS ({HIER}) SELECT key, round(sum(delta), 2) AS delta, (SELECT count(*) FROM (SELECT DISTINCT rack, key FROM m))::BIGINT AS cross_rows, (SELECT count(*) FROM m)::BIGINT AS raw_rows FROM m GROUP BY key")
def sync_hier(spark, sf):
    """Two-level merge: clients are nations, racks are regions."""
    sent = nation_messages(spark, sf)
    racks, total = S.hier_apply(sent, topology(spark, sf))
    rows = racks.agg(F.count(F.lit(1)).alias("cross_rows")).join(sent.agg(F.count(F.lit(1)).alias("raw_rows")))
    return total.select("key", F.round("delta", 2).alias("delta")).join(F.broadcast(rows))


@query(f"WITH m AS ({HIER}) SELECT client, key, round(sum(delta), 2) AS delta, count(*)::BIGINT AS merged FROM m GROUP BY ALL")
def sync_merge_saving(spark, sf):
    return S.merge_messages(nation_messages(spark, sf), "client", "key").select("client", "key", F.round("delta", 2).alias("delta"), "merged")


@query(f"WITH m AS ({HIER}) SELECT rack, client, count(*)::BIGINT AS sent, round(sum(delta), 2) AS delta FROM m GROUP BY ROLLUP (rack, client)")
def rollup_traffic(spark, sf):
    m = nation_messages(spark, sf).join(F.broadcast(topology(spark, sf)), "client")
    return m.rollup("rack", "client").agg(F.count(F.lit(1)).alias("sent"), F.round(F.sum("delta"), 2).alias("delta"))


@query("""WITH u AS (SELECT l_partkey AS key, (l_linenumber - 1) AS round, sum(l_quantity) AS p FROM lineitem GROUP BY ALL),
g AS (SELECT DISTINCT key, r AS round FROM (SELECT key, round AS r FROM u UNION ALL SELECT key, round + 2 FROM u))
SELECT g.key, g.round::INTEGER AS round, coalesce(sum(u.p) FILTER (u.round <= g.round), 0) AS pushed, coalesce(sum(u.p) FILTER (u.round + 2 <= g.round), 0) AS applied, coalesce(sum(u.p) FILTER (u.round <= g.round), 0) - coalesce(sum(u.p) FILTER (u.round + 2 <= g.round), 0) AS lag
FROM g LEFT JOIN u USING (key) GROUP BY g.key, g.round""".replace("LEFT JOIN u USING (key)", "LEFT JOIN u ON u.key = g.key"))
def sync_delay_trace(spark, sf):
    """Replies two rounds away; clients do not wait."""
    u = load(spark, sf, "lineitem").select(F.col("l_partkey").alias("key"), (F.col("l_linenumber") - 1).cast("int").alias("round"), F.col("l_quantity").alias("amount"))
    return S.delayed_trace(u, 2)


@query(f"WITH {UPD} SELECT seq::BIGINT AS seq, client, key, (SELECT 0) + row_number() OVER (PARTITION BY key, (seq - 1) // 16 ORDER BY seq) - 1 AS ahead, sum(amount) OVER (PARTITION BY key ORDER BY seq) AS val FROM upd")
def locked_trace(spark, sf):
    return S.locked_trace(updates(spark, sf, ordered=True), 16)


@query(f"""WITH {UPD}, p AS (SELECT key, (seq - 1) // 16 AS w, count(*) AS n FROM upd GROUP BY ALL), r AS (SELECT sum(n * (n - 1) // 2) AS retries, sum(n) AS n FROM p)
SELECT n::BIGINT AS records, retries::BIGINT AS retries, (4 * n + retries)::BIGINT AS round_trips, round((4 * n + retries) * 1e0 / 16, 3) AS cost FROM r""")
def locked_cost(spark, sf):
    return S.locked_cost(S.locked_trace(updates(spark, sf, ordered=True), 16), 1.0, 16)


@query(f"WITH {UPD} SELECT (count(*) * 16)::BIGINT AS value_bytes, (count(*) FILTER (e0 <> 0) * 16)::BIGINT AS delta_bytes FROM edits")
def bytes_value_vs_delta(spark, sf):
    u, _, r = setup(spark, sf)
    return S.bytes_sent(S.push_deltas(S.edit(r, u.where("round = 0"))))


@query(f"WITH {UPD}, m AS (SELECT key, sum(e) AS v FROM edits GROUP BY key) SELECT client, round(avg(abs(v - (e + 25e-2 * (v - e)))), 6) AS gap FROM edits JOIN m USING (key) GROUP BY client")
def sync_pooled_gap(spark, sf):
    """Copies kept similar by partial pooling stay apart from the common value."""
    u, m, r = setup(spark, sf)
    edited = S.edit(r, u)
    truth = S.apply_merged(m, S.messages(S.push_deltas(edited)))
    return S.pooled(edited, truth, 0.25).join(truth, "key").groupBy("client").agg(F.round(F.avg(F.abs(F.col("val") - F.col("cur"))), 6).alias("gap"))


@query(f"WITH {UPD}, m AS (SELECT key, sum(e) AS v FROM edits GROUP BY key) SELECT client, round(avg(abs(v - e)), 6) AS gap FROM edits JOIN m USING (key) GROUP BY client")
def sync_none_gap(spark, sf):
    """Replicas that never talk, against the merged truth."""
    u, m, r = setup(spark, sf)
    edited = S.edit(r, u)
    truth = S.apply_merged(m, S.messages(S.push_deltas(edited)))
    return edited.join(truth, "key").groupBy("client").agg(F.round(F.avg(F.abs(F.col("val") - F.col("cur"))), 6).alias("gap"))


@query(f"""WITH {UPD}, m AS (SELECT key, sum(e) AS v, sum(e0) AS v0 FROM edits GROUP BY key), g AS (SELECT abs(m.v - CASE WHEN e0 IS NULL THEN 0 ELSE v0 END) AS g FROM edits JOIN m USING (key))
SELECT count(*)::BIGINT AS replicas, round(avg(g), 6) AS mean_gap, max(g) AS max_gap, quantile_cont(g, 95e-2) AS p95_gap FROM g""")
def sync_staleness(spark, sf):
    """Gap after one of two rounds to the values after all updates."""
    u, m, r = setup(spark, sf)
    _, replica = S.run_sync(m, r, u, 1)
    truth = u.groupBy("key").agg(F.sum("amount").alias("val"))
    return S.staleness(replica, truth)


@query(f"WITH {UPD} SELECT p_partkey AS key, coalesce(sum(amount), 0) AS total FROM part LEFT JOIN upd ON key = p_partkey GROUP BY 1")
def sync_conservation(spark, sf):
    """While half of the differences are still under way, nothing is lost."""
    u, m, r = setup(spark, sf)
    pushed = S.push_deltas(S.edit(r, u.where("round = 0")))
    sent = S.messages(pushed)
    delivered, under_way = sent.where("client % 2 = 0"), sent.where("client % 2 = 1")
    new = S.apply_merged(m, delivered)
    during = S.edit(S.commit(pushed), u.where("round = 1"))
    back = S.absorb_master(during, S.replies(new, delivered, r))
    return S.conservation(new, back, under_way)


@query(f"WITH {UPD} SELECT key, 1::BIGINT AS owners FROM upd GROUP BY key")
def sync_single_owner(spark, sf):
    u, _, r = setup(spark, sf)
    return S.owners(S.messages(S.push_deltas(S.edit(r, u))), 16)


@query(f"WITH {UPD}, p AS (SELECT client, count(*) AS m FROM edits WHERE e <> 0 GROUP BY 1) SELECT sum(m)::BIGINT AS records, sum(m)::BIGINT AS round_trips, round(max(ceil(m / 100)) * 1e0, 3) AS cost FROM p")
def sync_cost_model(spark, sf):
    u, _, r = setup(spark, sf)
    return S.sync_cost(S.messages(S.push_deltas(S.edit(r, u))))


@query(f"WITH {UPD}, d AS (SELECT count(*) AS n FROM edits WHERE e <> 0) SELECT 'delta' AS protocol, n::BIGINT AS records, n::BIGINT AS round_trips FROM d UNION ALL SELECT 'locked', n::BIGINT, (4 * n)::BIGINT FROM d")
def sync_roundtrips(spark, sf):
    """Both protocols carry a client's sum for a key once in a pass."""
    u, _, r = setup(spark, sf)
    sent = S.messages(S.push_deltas(S.edit(r, u)))
    row = lambda df, name, k: df.agg(F.count(F.lit(1)).alias("records")).select(F.lit(name).alias("protocol"), "records", (F.col("records") * k).alias("round_trips"))
    return row(sent, "delta", 1).unionByName(row(sent, "locked", 4))


@query(f"WITH {UPD}, m AS (SELECT key, sum(e) AS v FROM edits GROUP BY key) SELECT client, key, v AS cur, v AS base, false AS inflight FROM edits JOIN m USING (key)")
def snap_quiesce(spark, sf):
    """Draining while half of the first differences are under way and second ones are made: every replica equals the master, nothing is lost."""
    u, m, r = setup(spark, sf)
    pushed = S.push_deltas(S.edit(r, u.where("round = 0")))
    sent = S.messages(pushed)
    delivered, under_way = sent.where("client % 2 = 0"), sent.where("client % 2 = 1")
    new = S.apply_merged(m, delivered)
    back = S.absorb_master(S.edit(S.commit(pushed), u.where("round = 1")), S.replies(new, delivered, r))
    return S.quiesce(new, back, in_flight=under_way)[1]


@query("""WITH li AS (SELECT (l_orderkey % 64)::INTEGER AS c64, l_partkey AS key FROM lineitem), p AS (SELECT unnest([8, 16, 32, 64]) AS p),
u AS (SELECT DISTINCT p, c64 % p AS client, key FROM li, p), h AS (SELECT p, key, count(*) AS holders FROM u GROUP BY ALL), d AS (SELECT p, client, count(*) AS m, sum(holders - 1) AS others FROM u JOIN h USING (p, key) GROUP BY ALL)
SELECT p::INTEGER AS clients, max(m)::BIGINT AS records, max(ceil(4 * m / 100))::BIGINT AS locked_waits, max(ceil(m / 100))::BIGINT AS delta_waits, round(avg(others / m), 6) AS rivals FROM d GROUP BY p""")
def w_sync_time(spark, sf):
    """Waits of the busiest client in one pass, for growing numbers of clients.

    Both schemes carry one record for each key that a client holds and have 100 requests under way; a lock, a read, a write and a
    release wait for one another, a difference is pushed once.  ``rivals``: other clients that hold a record's key, who can
    make a lock fail; differences never wait for them.
    """
    li = load(spark, sf, "lineitem").select((F.col("l_orderkey") % 64).cast("int").alias("c"), F.col("l_partkey").alias("key"))
    u = li.withColumn("clients", F.explode(F.array(*[F.lit(p) for p in (8, 16, 32, 64)]))).withColumn("client", F.col("c") % F.col("clients"))
    one = u.select("clients", "client", "key").distinct()
    held = one.join(one.groupBy("clients", "key").agg(F.count(F.lit(1)).alias("holders")), ["clients", "key"])
    d = held.groupBy("clients", "client").agg(F.count(F.lit(1)).alias("m"), F.sum(F.col("holders") - 1).alias("others"))
    return d.groupBy("clients").agg(F.max("m").alias("records"), F.max(F.ceil(4 * F.col("m") / 100)).alias("locked_waits"), F.max(F.ceil(F.col("m") / 100)).alias("delta_waits"), F.round(F.avg(F.col("others") / F.col("m")), 6).alias("rivals"))
