"""Hidden chain queries on the events of each user."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from latentspark.operators import chain as C, metrics
from latentspark.registry import query
from latentspark.sources.tables import load

U = "('0x' || substr(md5('5:{e}:' || {site}), 1, 13))::BIGINT / 4503599627370496.0::DOUBLE"
_num = lambda m: "[" + ", ".join(f"{x}::DOUBLE" for x in m) + "]"
MODEL = f"""model AS (SELECT {_num(C.INIT)} AS init, [{', '.join(_num(r) for r in C.TRANS)}] AS tr, [{', '.join(_num(r) for r in C.EMIT)}] AS em),
obs AS (SELECT user_id AS key, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) - 1 AS t, list_position(['click', 'error', 'purchase', 'signup', 'view'], event_type) AS b FROM events)"""
FORWARD = f"""{MODEL}, f AS (
SELECT key, t, init[1] * em[1][b] AS a, init[2] * em[2][b] AS c, init[3] * em[3][b] AS d, 0e0 AS ll FROM obs, model WHERE t = 0
UNION ALL SELECT o.key, o.t, (a * tr[1][1] + c * tr[2][1] + d * tr[3][1]) / (a + c + d) * em[1][o.b], (a * tr[1][2] + c * tr[2][2] + d * tr[3][2]) / (a + c + d) * em[2][o.b], (a * tr[1][3] + c * tr[2][3] + d * tr[3][3]) / (a + c + d) * em[3][o.b], ll + ln(a + c + d)
FROM f JOIN obs o ON o.key = f.key AND o.t = f.t + 1, model)"""


def users(spark, sf) -> DataFrame:
    return C.chains(load(spark, sf, "events").select("user_id", "ts", "event_id", "event_type"), C.SYMBOLS)


@query(f"WITH RECURSIVE {FORWARD} SELECT key, round(arg_max(ll + ln(a + c + d), t), 6) AS log_lik FROM f GROUP BY key")
def hmm_forward_ll(spark, sf):
    return users(spark, sf).select("key", F.round(C.forward(F.col("obs"))["ll"], 6).alias("log_lik"))


@query(f"WITH RECURSIVE {FORWARD} SELECT key, t::INTEGER AS t, round(a / (a + c + d), 9) AS p0, round(c / (a + c + d), 9) AS p1, round(d / (a + c + d), 9) AS p2 FROM f")
def hmm_filter(spark, sf):
    f = users(spark, sf).select("key", F.posexplode(C.filters(F.col("obs"))).alias("t", "p"))
    return f.select("key", "t", *[F.round(F.get("p", F.lit(k)), 9).alias(f"p{k}") for k in range(3)])


@query(f"""WITH RECURSIVE {FORWARD}, n AS (SELECT key, max(t) AS last FROM obs GROUP BY 1),
s AS (SELECT f.key, f.t, 1e0 AS x, 1e0 AS y, 1e0 AS w, a, c, d FROM f JOIN n ON n.key = f.key AND f.t = last
UNION ALL SELECT f.key, f.t, (tr[1][1] * em[1][o.b] * x + tr[1][2] * em[2][o.b] * y + tr[1][3] * em[3][o.b] * w) / (x + y + w), (tr[2][1] * em[1][o.b] * x + tr[2][2] * em[2][o.b] * y + tr[2][3] * em[3][o.b] * w) / (x + y + w), (tr[3][1] * em[1][o.b] * x + tr[3][2] * em[2][o.b] * y + tr[3][3] * em[3][o.b] * w) / (x + y + w), f.a, f.c, f.d
FROM s JOIN f ON f.key = s.key AND f.t = s.t - 1 JOIN obs o ON o.key = s.key AND o.t = s.t, model)
SELECT key, t::INTEGER AS t, round(a * x / (a * x + c * y + d * w), 6) AS p0, round(c * y / (a * x + c * y + d * w), 6) AS p1, round(d * w / (a * x + c * y + d * w), 6) AS p2 FROM s""")
def hmm_smooth(spark, sf):
    f = users(spark, sf).select("key", F.posexplode(C.smooth(F.col("obs"))).alias("t", "p"))
    return f.select("key", "t", *[F.round(F.get("p", F.lit(k)), 6).alias(f"p{k}") for k in range(3)])


@query(f"""WITH RECURSIVE {FORWARD}, g AS (
SELECT key, t, 1e-1 * em[1][b] AS a, 1e-1 * em[2][b] AS c, 8e-1 * em[3][b] AS d FROM obs, model WHERE t = 0
UNION ALL SELECT o.key, o.t, (a * tr[1][1] + c * tr[2][1] + d * tr[3][1]) / (a + c + d) * em[1][o.b], (a * tr[1][2] + c * tr[2][2] + d * tr[3][2]) / (a + c + d) * em[2][o.b], (a * tr[1][3] + c * tr[2][3] + d * tr[3][3]) / (a + c + d) * em[3][o.b]
FROM g JOIN obs o ON o.key = g.key AND o.t = g.t + 1, model)
SELECT f.t::INTEGER AS t, round(avg((abs(f.a / (f.a + f.c + f.d) - g.a / (g.a + g.c + g.d)) + abs(f.c / (f.a + f.c + f.d) - g.c / (g.a + g.c + g.d)) + abs(f.d / (f.a + f.c + f.d) - g.d / (g.a + g.c + g.d))) / 2), 6) AS tv FROM f JOIN g USING (key, t) GROUP BY f.t""")
def hmm_forgetting(spark, sf):
    """Mean distance of filters from two starts, by step."""
    return C.forgetting(users(spark, sf), [0.1, 0.1, 0.8]).groupBy("t").agg(F.round(F.avg("tv"), 6).alias("tv"))


@query(f"""WITH {MODEL}, s AS (SELECT key, t, b, floor({U.format(e=9, site="key || ':' || t")} * 3)::INTEGER AS z FROM obs), l AS (SELECT *, lag(z) OVER (PARTITION BY key ORDER BY t) AS p FROM s)
SELECT key, round(sum(ln(CASE WHEN p IS NULL THEN init[z + 1] ELSE tr[p + 1][z + 1] END) + ln(em[z + 1][b])), 6) AS log_joint FROM l, model GROUP BY key""")
def chain_log_joint(spark, sf):
    from latentspark.functions.rng import uniform

    steps = users(spark, sf).select("key", F.posexplode("obs").alias("t", "b")).withColumn("state", F.floor(uniform(5, 9, "key", "t") * 3).cast("int"))
    return C.chain_log_joint(steps).select("key", F.round("log_joint", 6).alias("log_joint"))


def pf_sql(n: int, proposal: str) -> str:
    prior = [f"CASE WHEN p.z IS NULL THEN init[{k}] ELSE tr[p.z + 1][{k}] END" for k in (1, 2, 3)]
    u = U.format(e=0, site="o.key || ':' || p.particle || ':' || o.t")
    f = [f"({prior[k]}) * em[{k + 1}][o.b]" for k in range(3)] if proposal == "posterior" else [f"({x})" for x in prior]
    q = [f"floor(({x}) * 1099511627776e0)::BIGINT" for x in f]
    if proposal == "uniform":
        pick = f"floor({u} * 3)::INTEGER"
    else:
        pick = f"CASE WHEN ({q[0]})::DOUBLE > {u} * ({q[0]} + {q[1]} + {q[2]}) THEN 0 WHEN ({q[0]} + {q[1]})::DOUBLE > {u} * ({q[0]} + {q[1]} + {q[2]}) THEN 1 ELSE 2 END"
    gain = f"ln({f[0]} + {f[1]} + {f[2]})" if proposal == "posterior" else "ln(em[zn + 1][b])" if proposal == "prior" else "ln(em[zn + 1][b] * pz[zn + 1] * 3)"
    step = f"SELECT o.key, p.particle, o.t, o.b, {pick} AS zn, [{', '.join(prior)}] AS pz, p.w AS w0, {gain if proposal == 'posterior' else '0e0'} AS g FROM {{source}} p JOIN obs o ON o.key = p.key AND o.t = p.t + 1, model"
    extra = "" if proposal == "posterior" else f", w0 + {gain} AS w"
    new = f"SELECT key, particle, t, zn AS z, {'w0 + g AS w' if proposal == 'posterior' else extra[2:]} FROM ({{inner}}), model"
    start = f"(SELECT DISTINCT key, i AS particle, -1 AS t, NULL::INTEGER AS z, 0e0 AS w FROM obs, range(0, {n}) r(i))"
    return f"{MODEL}, pf AS ({new.format(inner=step.format(source=start))} UNION ALL {new.format(inner=step.format(source='pf'))}), ends AS (SELECT key, particle, arg_max(w, t) AS log_w FROM pf GROUP BY ALL)"


@query(f"WITH RECURSIVE {pf_sql(4, 'posterior')} SELECT key, particle::INTEGER AS particle, round(log_w, 6) AS log_w FROM ends")
def pf_posterior(spark, sf):
    return C.particles(users(spark, sf), 4, "posterior").select("key", "particle", F.round("log_w", 6).alias("log_w"))


@query(f"WITH RECURSIVE {pf_sql(4, 'prior')} SELECT key, particle::INTEGER AS particle, round(log_w, 6) AS log_w FROM ends")
def pf_prior(spark, sf):
    return C.particles(users(spark, sf), 4, "prior").select("key", "particle", F.round("log_w", 6).alias("log_w"))


@query(f"WITH RECURSIVE {pf_sql(4, 'uniform')} SELECT key, particle::INTEGER AS particle, round(log_w, 6) AS log_w FROM ends")
def pf_weights(spark, sf):
    """Any proposal: here an even one, weights emission times transition over proposal."""
    return C.particles(users(spark, sf), 4, "uniform").select("key", "particle", F.round("log_w", 6).alias("log_w"))


@query(f"WITH RECURSIVE {pf_sql(4, 'posterior')}, m AS (SELECT key, max(log_w) AS m FROM ends GROUP BY 1) SELECT key, round(max(m) + ln(avg(exp(log_w - m))), 6) AS log_evidence FROM ends JOIN m USING (key) GROUP BY key")
def pf_evidence(spark, sf):
    return C.log_evidence(C.particles(users(spark, sf), 4)).select("key", F.round("log_evidence", 6).alias("log_evidence"))


@query(f"WITH RECURSIVE {pf_sql(4, 'posterior')}, m AS (SELECT key, exp(log_w - max(log_w) OVER (PARTITION BY key)) AS w FROM ends) SELECT key, round(sum(w) ** 2 / sum(w * w), 6) AS ess FROM m GROUP BY key")
def pf_ess(spark, sf):
    return metrics.ess(C.particles(users(spark, sf), 4), "key").select("key", F.round("ess", 6).alias("ess"))


@query(f"""WITH RECURSIVE {pf_sql(4, 'posterior')}, w AS (SELECT *, exp(log_w - max(log_w) OVER (PARTITION BY key)) AS w FROM ends), s AS (SELECT *, w / sum(w) OVER (PARTITION BY key) AS s FROM w),
h AS (SELECT key, particle, sum(s) OVER (PARTITION BY key ORDER BY particle ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS hi FROM s)
SELECT e.key, e.particle::INTEGER AS slot, coalesce((SELECT min(h.particle) FROM h WHERE h.key = e.key AND h.hi > (e.particle + {U.format(e=1, site='e.key')}) / 4), 3)::INTEGER AS parent FROM ends e""")
def pf_resample_systematic(spark, sf):
    return C.resample(C.particles(users(spark, sf), 4)).select("key", "slot", "parent")


@query(f"WITH RECURSIVE {pf_sql(1, 'posterior')} SELECT key, t::INTEGER AS t, z AS state FROM pf")
def single_particle_path(spark, sf):
    return C.single_particle(users(spark, sf))


@query(f"""WITH RECURSIVE {FORWARD}, last AS (SELECT key, arg_max([a, c, d], t) AS x FROM f GROUP BY 1) SELECT round(avg((abs(x[1] / list_sum(x) - 5e-1) + abs(x[2] / list_sum(x) - 3e-1) + abs(x[3] / list_sum(x) - 2e-1)) / 2), 6) AS tv FROM last""")
def tv_filter(spark, sf):
    """Mean distance of the last filter from the start distribution."""
    f = users(spark, sf).select("key", F.posexplode(C.forward(F.col("obs"))["a"]).alias("k", "p"))
    base = f.select("key", "k", F.get(C._lit(C.INIT), F.col("k")).alias("p"))
    return metrics.tv_distance(f, base, ["key"], "k").agg(F.round(F.avg("tv"), 6).alias("tv"))


@query("""WITH RECURSIVE y AS (SELECT row_number() OVER (ORDER BY ts::DATE) - 1 AS t, avg(value) AS y FROM events GROUP BY ts::DATE), k AS (
SELECT t, 0e0 + 101 / 105e0 * (y - 0) AS m, 101 - 101 * 101 / 105e0 AS v, -5e-1 * (ln(2 * pi() * 105) + y * y / 105) AS ll FROM y WHERE t = 0
UNION ALL SELECT y.t, m + (v + 1) / (v + 5) * (y - m), v + 1 - (v + 1) * (v + 1) / (v + 5), ll - 5e-1 * (ln(2 * pi() * (v + 5)) + (y - m) ** 2 / (v + 5)) FROM k JOIN y ON y.t = k.t + 1)
SELECT t::INTEGER AS t, round(m, 6) AS m, round(v, 6) AS v, round(ll, 6) AS ll FROM k""")
def kalman_daily(spark, sf):
    daily = load(spark, sf, "events").groupBy(F.to_date("ts").alias("day")).agg(F.avg("value").alias("y"))
    series = daily.agg(F.array_sort(F.collect_list(F.struct("day", "y"))).alias("s")).select(F.col("s.y").alias("y"))  # one row for each day
    return series.select(F.posexplode(C.kalman(F.col("y"))).alias("t", "k")).select("t", *[F.round(F.col(f"k.{c}"), 6).alias(c) for c in ("m", "v", "ll")])


@query()
def pf_spread(spark, sf):
    return C.spread(users(spark, sf), [1, 4, 16])


@query()
def pf_vs_single(spark, sf):
    """Error of the evidence estimate with one and with many particles, both proposals."""
    u = users(spark, sf)
    a = C.spread(u, [1, 16], "posterior").withColumn("proposal", F.lit("posterior"))
    return a.unionByName(C.spread(u, [1, 16], "prior").withColumn("proposal", F.lit("prior")))


@query()
def pf_resampled(spark, sf):
    """Error of the evidence by filters that resample, by their number of particles; the prior proposal."""
    return C.resampled_spread(users(spark, sf), [1, 4, 16, 64], "prior")


@query()
def pf_own_proposal(spark, sf):
    """A proposal of the caller's own: the root of the one-step posterior."""
    return C.log_evidence(C.particles(users(spark, sf), 16, lambda prior, e: [F.sqrt(p * x) for p, x in zip(prior, e, strict=True)]))


@query(f"WITH RECURSIVE {FORWARD} SELECT key, round(arg_max(ll + ln(a + c + d), t), 6) AS log_lik FROM f GROUP BY key")
def hmm_model_tables(spark, sf):
    """The likelihood under a model that comes from tables."""
    model = C.ChainModel.from_tables(*C.EXAMPLE.to_tables(spark))
    return users(spark, sf).select("key", F.round(C.forward(F.col("obs"), model=model)["ll"], 6).alias("log_lik"))


@query("SELECT conv_id, turn, role, lag(role) OVER (PARTITION BY conv_id ORDER BY turn) AS before, (turn - lag(turn) OVER (PARTITION BY conv_id ORDER BY turn))::BIGINT AS gap FROM conversations")
def conv_turns(spark, sf):
    from pyspark.sql import Window as W

    w = W.partitionBy("conv_id").orderBy("turn")
    return load(spark, sf, "conversations").select("conv_id", "turn", "role", F.lag("role").over(w).alias("before"), (F.col("turn") - F.lag("turn").over(w)).alias("gap"))


@query(f"""WITH t AS (SELECT conv_id AS id, turn, floor({U.format(e=0, site="conv_id || ':' || turn")} * 2)::INTEGER AS z FROM conversations),
n AS (SELECT a.id, a.turn, a.z, coalesce((SELECT count(*) FROM t b WHERE b.id = a.id AND abs(b.turn - a.turn) = 1 AND b.z = 0), 0) AS n0, coalesce((SELECT count(*) FROM t b WHERE b.id = a.id AND abs(b.turn - a.turn) = 1 AND b.z = 1), 0) AS n1 FROM t a)
SELECT id, turn, CASE WHEN turn % 2 = 1 THEN z WHEN floor(exp(8e-1 * n0) * 1099511627776e0) > {U.format(e=1, site="id || ':' || turn")} * (floor(exp(8e-1 * n0) * 1099511627776e0) + floor(exp(8e-1 * n1) * 1099511627776e0)) THEN 0 ELSE 1 END AS z FROM n""")
def potts_turns(spark, sf):
    """Undirected chain over the turns of a conversation: the even half of one sweep."""
    from latentspark.functions.rng import pick, scaled, uniform

    t = load(spark, sf, "conversations").select(F.col("conv_id").alias("id"), "turn").withColumn("z", F.floor(uniform(5, 0, "id", "turn") * 2).cast("int"))
    b = t.select("id", F.explode(F.array(F.col("turn") - 1, F.col("turn") + 1)).alias("turn"), F.col("z").alias("zb"))
    n = b.groupBy("id", "turn").agg(F.sum(F.when(F.col("zb") == 0, 1).otherwise(0)).alias("n0"), F.sum(F.when(F.col("zb") == 1, 1).otherwise(0)).alias("n1"))
    j = t.join(n, ["id", "turn"], "left").fillna(0, ["n0", "n1"])
    draw = pick([scaled(F.exp(F.lit(0.8) * F.col("n0"))), scaled(F.exp(F.lit(0.8) * F.col("n1")))], uniform(5, 1, "id", "turn"))
    return j.select("id", "turn", F.when(F.col("turn") % 2 == 1, F.col("z")).otherwise(draw).alias("z"))
