"""Mixture queries: part prices in one dimension, line items in two."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window as W, functions as F

from latentspark.operators import metrics, mixture as M
from latentspark.registry import query
from latentspark.sources.tables import load

SEED, K = 3, 2
U = "('0x' || substr(md5('3:{e}:' || {site}), 1, 13))::BIGINT / 4503599627370496.0::DOUBLE"
PTS = f"pts AS (SELECT p_partkey AS id, p_retailprice / 1000e0 AS x FROM part), z0 AS (SELECT *, floor({U.format(e=0, site='id')} * 2)::INTEGER AS z FROM pts)"


def points(spark, sf) -> DataFrame:
    return load(spark, sf, "part").select(F.col("p_partkey").alias("id"), (F.col("p_retailprice") / 1000.0).alias("x"))


def comp_sql(z: str, out: str, e: int) -> str:
    return f""", s_{out} AS (SELECT j::INTEGER AS j, count(z) AS n, coalesce(sum(x), 0) AS s FROM range(0, 2) r(j) LEFT JOIN {z} ON z = j GROUP BY j),
c_{out} AS (SELECT j, n, s / 1e0 / (n / 1e0 + 1 / 100e0) + sqrt(-2 * ln(1 - {U.format(e=e, site="j || ':0:a'")})) * cos(2 * pi() * {U.format(e=e, site="j || ':0:b'")}) / sqrt(n / 1e0 + 1 / 100e0) AS m FROM s_{out}),
w_{out} AS (SELECT id, x, (x - a.m) ** 2 AS d0, (x - b.m) ** 2 AS d1 FROM {z}, c_{out} a, c_{out} b WHERE a.j = 0 AND b.j = 1),
q_{out} AS (SELECT *, floor(exp((least(d0, d1) - d0) / 2e0) * 1099511627776e0)::BIGINT AS q0, floor(exp((least(d0, d1) - d1) / 2e0) * 1099511627776e0)::BIGINT AS q1 FROM w_{out}),
{out} AS (SELECT id, x, CASE WHEN q0::DOUBLE > {U.format(e=e, site='id')} * (q0 + q1) THEN 0 ELSE 1 END AS z FROM q_{out})"""


@query(f"WITH {PTS} SELECT z AS j, count(*)::BIGINT AS n, round(sum(x), 6) AS s_x, round(sum(x * x), 6) AS ss_x FROM z0 GROUP BY 1")
def mix_component_stats(spark, sf):
    s = M.component_stats(M.init_memberships(points(spark, sf), K, SEED), ["x"])
    return s.select("j", "n", F.round("s_x", 6).alias("s_x"), F.round("ss_x", 6).alias("ss_x"))


@query(f"WITH {PTS}{comp_sql('z0', 'z1', 1)} SELECT id, z FROM z1")
def mix_membership_draw(spark, sf):
    z = M.init_memberships(points(spark, sf), K, SEED)
    params = M.draw_components(M.component_stats(z, ["x"]), ["x"], K, seed=SEED, epoch=1)
    return M.draw_memberships(z, params, ["x"], K, seed=SEED, epoch=1).select("id", "z")


@query(f"WITH {PTS}{comp_sql('z0', 'z1', 1)}{comp_sql('z1', 'z2', 2)} SELECT id, z FROM z2")
def mix_gibbs_k2(spark, sf):
    return M.gibbs(points(spark, sf), ["x"], K, 2, seed=SEED).select("id", "z")


MODES = "m AS (SELECT j, coalesce(sum(x), 0) / (count(x) + 1 / 100e0) AS m FROM range(0, 2) r(j) LEFT JOIN z0 ON z = j GROUP BY j)"


@query(f"WITH {PTS}, {MODES} SELECT id, CASE WHEN (x - a.m) ** 2 <= (x - b.m) ** 2 THEN 0 ELSE 1 END AS z FROM z0, m a, m b WHERE a.j = 0 AND b.j = 1")
def mix_map_assign(spark, sf):
    return M.gibbs(points(spark, sf), ["x"], K, 1, seed=SEED, mode="map").select("id", "z")


@query(f"""WITH {PTS}{comp_sql('z0', 'z1', 1)} SELECT round((SELECT sum(-(5e-1 * ln(2 * pi()) + ln(10)) - m * m / 200e0) FROM c_z1), 6) AS prior, round(-count(*) * ln(2), 6) AS membership,
round(sum(-5e-1 * ln(2 * pi()) - (x - m) ** 2 / 2), 6) AS likelihood FROM z1 JOIN c_z1 ON z = j""")
def mix_log_joint(spark, sf):
    z = M.init_memberships(points(spark, sf), K, SEED)
    params = M.draw_components(M.component_stats(z, ["x"]), ["x"], K, seed=SEED, epoch=1)
    z = M.draw_memberships(z, params, ["x"], K, seed=SEED, epoch=1)
    j = M.log_joint(z, params, ["x"], K)
    return j.select(*[F.round(c, 6).alias(c) for c in ("prior", "membership", "likelihood")])


@query(f"""WITH {PTS}, s AS (SELECT z AS j, count(*)::DOUBLE AS n, sum(x) AS s, sum(x * x) AS ss FROM z0 GROUP BY 1),
t AS (SELECT id, j, x, n, n + 1 / 100e0 AS pr, s, 1e-1 + n AS kn, 1 + n / 2 AS an, 1 + (ss - s * s / (1e-1 + n)) / 2 AS bn FROM pts, s),
v AS (SELECT *, 1 + 1 / pr AS var, s / pr AS mean, bn * (kn + 1) / (an * kn) AS sc FROM t)
SELECT id, j, round(-5e-1 * ln(2 * pi() * var) - (x - mean) ** 2 / (2 * var), 6) AS known, round(lgamma(an + 5e-1) - lgamma(an) - 5e-1 * ln(2 * pi() * an * sc) - (an + 5e-1) * ln(1 + (x - s / kn) ** 2 / (2 * an * sc)), 6) AS diag FROM v""")
def mix_collapsed_predictive(spark, sf):
    p = points(spark, sf)
    s = M.component_stats(M.init_memberships(p, K, SEED), ["x"])
    j = p.crossJoin(F.broadcast(s))  # one row for each component
    args = (F.col("n").cast("double"), F.col("s_x"), F.col("ss_x"), F.col("x"))
    return j.select("id", "j", F.round(M.collapsed_predictive(*args, "known"), 6).alias("known"), F.round(M.collapsed_predictive(*args, "diag"), 6).alias("diag"))


FROZEN = f"""WITH {PTS}, s AS (SELECT z AS j, count(*)::DOUBLE AS n, sum(x) AS s FROM z0 GROUP BY 1),
t AS (SELECT id, x, z, j, n - (z = j)::INTEGER AS n, s - (z = j)::INTEGER * x AS s FROM z0, s),
l AS (SELECT *, ln(n + 1) - 5e-1 * ln(2 * pi() * (1 + 1 / (n + 1 / 100e0))) - (x - s / (n + 1 / 100e0)) ** 2 / (2 * (1 + 1 / (n + 1 / 100e0))) AS l FROM t),
q AS (SELECT id, j, floor(exp(l - max(l) OVER (PARTITION BY id)) * 1099511627776e0)::BIGINT AS q FROM l)
SELECT id, CASE WHEN (max(q) FILTER (j = 0))::DOUBLE > {U.format(e=1, site='id')} * sum(q) THEN 0 ELSE 1 END AS z FROM q GROUP BY id"""


@query(FROZEN)
def mix_frozen_sweep(spark, sf):
    return M.sweep_frozen(M.init_memberships(points(spark, sf), K, SEED), ["x"], K, seed=SEED).select("id", "z")


@query(f"""WITH {PTS}, s AS (SELECT z AS j, count(*)::DOUBLE AS n, sum(x) AS s, sum(x * x) AS ss FROM z0 GROUP BY 1),
t AS (SELECT id, x, j, n - (z = j)::INTEGER AS n, s - (z = j)::INTEGER * x AS s, ss - (z = j)::INTEGER * x * x AS ss FROM z0, s),
v AS (SELECT *, 1e-1 + n AS kn, 1 + n / 2 AS an, 1 + (ss - s * s / (1e-1 + n)) / 2 AS bn FROM t),
l AS (SELECT id, j, ln(n + 1) + lgamma(an + 5e-1) - lgamma(an) - 5e-1 * ln(2 * pi() * an * (bn * (kn + 1) / (an * kn))) - (an + 5e-1) * ln(1 + (x - s / kn) ** 2 / (2 * an * (bn * (kn + 1) / (an * kn)))) AS l FROM v),
q AS (SELECT id, j, floor(exp(l - max(l) OVER (PARTITION BY id)) * 1099511627776e0)::BIGINT AS q FROM l)
SELECT id, CASE WHEN (max(q) FILTER (j = 0))::DOUBLE > {U.format(e=1, site='id')} * sum(q) THEN 0 ELSE 1 END AS z FROM q GROUP BY id""")
def mix_frozen_diag(spark, sf):
    """The frozen sweep with unknown means and spreads."""
    return M.sweep_frozen(M.init_memberships(points(spark, sf), K, SEED), ["x"], K, seed=SEED, cov="diag").select("id", "z")


def planes(spark, sf) -> DataFrame:
    """Every line item once: lines are numbered in their order, as order and line number do not name a row."""
    li = load(spark, sf, "lineitem")
    nth = F.row_number().over(W.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_shipdate"))
    return li.select((F.col("l_orderkey") * 1000 + nth).alias("id"), (F.col("l_quantity") / 10).alias("x"), (F.col("l_discount") * 20).alias("y"))


@query("""WITH li AS (SELECT l_orderkey * 1000 + row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_extendedprice, l_shipdate) AS id, l_quantity::DOUBLE / 10 AS x, l_discount::DOUBLE * 20 AS y FROM lineitem)
SELECT floor(('0x' || substr(md5('3:0:' || id), 1, 13))::BIGINT / 4503599627370496e0 * 3)::INTEGER AS j, count(*)::BIGINT AS n, round(sum(x), 4) AS s_x, round(sum(y), 4) AS s_y, round(sum(x * x), 4) AS ss_xx, round(sum(x * y), 4) AS ss_xy, round(sum(y * y), 4) AS ss_yy FROM li GROUP BY 1""")
def mix_full_stats(spark, sf):
    """Statistics of components with a full covariance."""
    s = M.full_stats(M.init_memberships(planes(spark, sf), 3, 3), ["x", "y"])
    cells = [F.round(F.get("s", F.lit(i)), 4).alias(f"s_{c}") for i, c in enumerate("xy")] + [F.round(F.get("ss", F.lit(i)), 4).alias(f"ss_{c}") for i, c in ((0, "xx"), (1, "xy"), (3, "yy"))]
    return s.select("j", "n", *cells)


@query()
def mix_frozen_full(spark, sf):
    """The frozen sweep with unknown means and full covariances."""
    return M.sweep_full(M.init_memberships(planes(spark, sf), 3, SEED), ["x", "y"], 3, seed=SEED).select("id", "z")


@query()
def mix_drawn_spread(spark, sf):
    """Means and full covariances are drawn, then memberships given them: two epochs."""
    from latentspark.operators.snapshot import materialiser

    return M.gibbs_gaussian(planes(spark, sf), ["x", "y"], 3, 2, seed=SEED, cut=materialiser(spark)).select("id", "z")


@query()
def mix_seq_collapsed(spark, sf):
    """Sequential collapsed sampler: one worker, live statistics."""
    return M.sweep_live(M.init_memberships(points(spark, sf), K, SEED), ["x"], K, 1, seed=SEED)


@query()
def mix_stale_collapsed(spark, sf):
    """Eight workers with live statistics of their own."""
    return M.sweep_live(M.init_memberships(planes(spark, sf), 3, SEED), ["x", "y"], 3, 8, seed=SEED)


@query(f"WITH {PTS}{comp_sql('z0', 'z1', 1)}, e AS (SELECT x, exp(-d0 / 2) AS e0, exp(-d1 / 2) AS e1 FROM w_z1), r AS (SELECT 0 AS j, x, e0 / (e0 + e1) AS r FROM e UNION ALL SELECT 1, x, e1 / (e0 + e1) FROM e) SELECT j::INTEGER AS j, round(sum(r), 6) AS weight, round(sum(r * x) / sum(r), 6) AS m_x FROM r GROUP BY j")
def mix_em_step(spark, sf):
    z = M.init_memberships(points(spark, sf), K, SEED)
    params = M.draw_components(M.component_stats(z, ["x"]), ["x"], K, seed=SEED, epoch=1)
    return M.em_step(points(spark, sf), params, ["x"], K).select("j", F.round("weight", 6).alias("weight"), F.round("m_x", 6).alias("m_x"))


@query(f"SELECT c_custkey AS id, floor({U.format(e=0, site='c_custkey')} * 2)::INTEGER AS z FROM customer")
def state_extend(spark, sf):
    c = load(spark, sf, "customer").select(F.col("c_custkey").alias("id"))
    old = M.init_memberships(c.where("id % 3 <> 0"), K, SEED)
    return M.extend_state(old, c, K, SEED)


@query("""WITH e AS (SELECT row_number() OVER () AS r, embedding FROM embeddings), x AS (SELECT r, unnest(range(0, len(embedding))) AS i, unnest(embedding)::DOUBLE AS x FROM e)
SELECT -1 AS i, -1 AS j, count(*)::DOUBLE AS v FROM e UNION ALL SELECT i::INTEGER, -1, round(sum(x), 4) FROM x GROUP BY i
UNION ALL SELECT a.i::INTEGER, b.i::INTEGER, round(sum(a.x * b.x), 4) FROM x a JOIN x b ON a.r = b.r AND b.i <= a.i GROUP BY a.i, b.i""")
def moments_sync(spark, sf):
    """First and second moments of all coordinates: what a subspace model keeps in step."""
    return M.moments_of_vectors(load(spark, sf, "embeddings"), "embedding").select("i", "j", F.round("v", 4).alias("v"))


@query("""WITH t AS (SELECT (user_id % 4)::INTEGER AS chain, event_id AS epoch, value FROM events), l AS (SELECT *, lag(value) OVER (PARTITION BY chain ORDER BY epoch) AS p FROM t),
c AS (SELECT chain, count(*) AS n, avg(value) AS m, var_samp(value) AS v, corr(value, p) AS c FROM l GROUP BY 1)
SELECT count(*)::BIGINT AS chains, round(sqrt(((max(n) - 1) / max(n)::DOUBLE * avg(v) + var_samp(m)) / avg(v)), 6) AS r_hat, round(avg(c), 6) AS autocorrelation FROM c""")
def mix_rhat(spark, sf):
    t = load(spark, sf, "events").select((F.col("user_id") % 4).cast("int").alias("chain"), F.col("event_id").alias("epoch"), "value")
    return metrics.mixing(t)
