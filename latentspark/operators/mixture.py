"""Gaussian mixtures: alternating, hard, soft, and collapsed samplers in three degrees of staleness."""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, functions as F

from latentspark.functions.rng import normal, pick, scaled, uniform
from latentspark.functions.special import lgamma, lgamma_array

LOG2PI = math.log(2 * math.pi)


def init_memberships(points: DataFrame, k: int, seed: int = 3) -> DataFrame:
    """(id, x.., z)."""
    return points.withColumn("z", F.floor(uniform(seed, 0, "id") * k).cast("int"))


def component_stats(z: DataFrame, dims: list[str]) -> DataFrame:
    """(j, n, s_*, ss_*): counts, sums and sums of squares; additive, combined map-side."""
    aggs = [F.count(F.lit(1)).alias("n")]
    for d in dims:
        aggs += [F.sum(d).alias(f"s_{d}"), F.sum(F.col(d) * F.col(d)).alias(f"ss_{d}")]
    return z.groupBy(F.col("z").alias("j")).agg(*aggs)


def _wide(stats: DataFrame, k: int, cols: list[str]) -> DataFrame:
    """One row with a column for each component and statistic; zeros for empty components."""
    return stats.agg(*[F.coalesce(F.max(F.when(F.col("j") == j, F.col(c))), F.lit(0)).alias(f"{c}_{j}") for j in range(k) for c in cols])


def draw_components(stats: DataFrame, dims: list[str], k: int, sigma: float = 1.0, tau: float = 10.0, seed: int = 3, epoch: int = 1, mode: str = "draw") -> DataFrame:
    """(j, m_*, n): means from their normal posteriors, prior N(0, tau^2), known spread sigma; mode ``map`` takes the posteriors' modes."""
    every = stats.sparkSession.range(k).select(F.col("id").cast("int").alias("j")).join(stats, "j", "left").fillna(0)
    out = [F.col("j"), F.col("n")]
    for i, d in enumerate(dims):
        precision = F.col("n") / F.lit(sigma**2) + F.lit(1 / tau**2)
        mean = F.col(f"s_{d}") / F.lit(sigma**2) / precision
        out.append((mean if mode == "map" else mean + normal(seed, epoch, "j", F.lit(i)) / F.sqrt(precision)).alias(f"m_{d}"))
    return every.select(*out)


def draw_memberships(points: DataFrame, params: DataFrame, dims: list[str], k: int, sigma: float = 1.0, seed: int = 3, epoch: int = 1, mode: str = "draw") -> DataFrame:
    """New z for all points, independent of one another; mode ``map`` takes the likeliest component (first on ties)."""
    row = F.broadcast(_wide(params, k, [f"m_{d}" for d in dims]))  # one row
    j = points.join(row)
    d2 = [sum((F.pow(F.col(d) - F.col(f"m_{d}_{i}"), 2) for d in dims[1:]), F.pow(F.col(dims[0]) - F.col(f"m_{dims[0]}_{i}"), 2)) for i in range(k)]
    if mode == "map":
        least = F.least(*d2) if k > 1 else d2[0]
        z = F.lit(k - 1)
        for i in range(k - 1, -1, -1):
            z = F.when(d2[i] == least, i).otherwise(z)
    else:
        top = F.least(*d2) if k > 1 else d2[0]  # shift, so that the largest weight is one
        z = pick([scaled(F.exp((top - x) / F.lit(2 * sigma**2))) for x in d2], uniform(seed, epoch, "id"))
    return j.select(*[c for c in points.columns if c != "z"], z.cast("int").alias("z"))


def gibbs(points: DataFrame, dims: list[str], k: int, epochs: int, sigma: float = 1.0, seed: int = 3, mode: str = "draw", cut=None) -> DataFrame:
    """Alternate components given memberships and memberships given components."""
    z = init_memberships(points, k, seed)
    for epoch in range(1, epochs + 1):
        params = draw_components(component_stats(z, dims), dims, k, sigma, seed=seed, epoch=epoch, mode=mode)
        z = draw_memberships(z, params, dims, k, sigma, seed, epoch, mode)
        if cut is not None:
            z = cut(z)
    return z


def log_joint(z: DataFrame, params: DataFrame, dims: list[str], k: int, sigma: float = 1.0, tau: float = 10.0) -> DataFrame:
    """(prior, membership, likelihood): the three parts of the joint log-probability."""
    p = F.broadcast(params)  # k rows
    prior = params.agg(sum((F.sum(-F.lit(0.5 * LOG2PI + math.log(tau)) - F.pow(F.col(f"m_{d}"), 2) / F.lit(2 * tau**2)) for d in dims[1:]), F.sum(-F.lit(0.5 * LOG2PI + math.log(tau)) - F.pow(F.col(f"m_{dims[0]}"), 2) / F.lit(2 * tau**2))).alias("prior"))
    one = lambda d: -F.lit(0.5 * LOG2PI + math.log(sigma)) - F.pow(F.col(d) - F.col(f"m_{d}"), 2) / F.lit(2 * sigma**2)
    body = z.join(p, z["z"] == p["j"]).agg((F.count(F.lit(1)) * F.lit(-math.log(k))).alias("membership"), F.sum(sum((one(d) for d in dims[1:]), one(dims[0]))).alias("likelihood"))
    return prior.join(F.broadcast(body)).select("prior", "membership", "likelihood")


def collapsed_predictive(n: Column, s: Column, ss: Column, x: Column, cov: str = "known", sigma: float = 1.0, tau: float = 10.0, a0: float = 1.0, b0: float = 1.0, k0: float = 0.1) -> Column:
    """Log predictive of one coordinate given a component's statistics, its parameters integrated out.

    ``known``: normal with known spread.  ``diag``: Student-t from the normal-inverse-gamma prior with mean 0.
    """
    if cov == "known":
        precision = n / F.lit(sigma**2) + F.lit(1 / tau**2)
        var = F.lit(sigma**2) + 1 / precision
        mean = s / F.lit(sigma**2) / precision
        return -0.5 * F.log(F.lit(2 * math.pi) * var) - F.pow(x - mean, 2) / (2 * var)
    kn = F.lit(k0) + n
    mean = s / kn
    an = F.lit(a0) + n / 2
    bn = F.lit(b0) + (ss - s * s / kn) / 2
    scale = bn * (kn + 1) / (an * kn)
    return lgamma(an + 0.5) - lgamma(an) - 0.5 * F.log(F.lit(2 * math.pi) * an * scale) - (an + 0.5) * F.log(1 + F.pow(x - mean, 2) / (2 * an * scale))


def sweep_frozen(z: DataFrame, dims: list[str], k: int, sigma: float = 1.0, tau: float = 10.0, seed: int = 3, epoch: int = 1, cov: str = "known") -> DataFrame:
    """Collapsed sweep in which every point reads the statistics at the start of the epoch less itself; ``cov``: known or diag."""
    stats = component_stats(z, dims)
    cols = ["n", *[f"{s}_{d}" for d in dims for s in ("s", "ss")]]
    j = z.join(F.broadcast(_wide(stats, k, cols)))  # one row
    logs = []
    for i in range(k):
        own = F.when(F.col("z") == i, 1.0).otherwise(0.0)
        n = F.col(f"n_{i}") - own
        part = F.log(n + F.lit(1.0))  # symmetric Dirichlet weight 1
        for d in dims:
            part = part + collapsed_predictive(n, F.col(f"s_{d}_{i}") - own * F.col(d), F.col(f"ss_{d}_{i}") - own * F.col(d) * F.col(d), F.col(d), cov, sigma, tau)
        logs.append(part.alias(f"l{i}"))
    t = j.select(*z.columns, *logs)
    top = F.greatest(*[F.col(f"l{i}") for i in range(k)])
    q = [scaled(F.exp(F.col(f"l{i}") - top)) for i in range(k)]
    return t.select(*[c for c in z.columns if c != "z"], pick(q, uniform(seed, epoch, "id")).alias("z"))


def log_student_full(x: np.ndarray, n: float, s: np.ndarray, outer: np.ndarray, k0: float = 0.1, v0: float | None = None) -> float:
    """Log predictive with a full covariance: normal-inverse-Wishart prior with mean 0 and identity scale."""
    d = len(x)
    v0 = v0 or d + 2.0
    kn, vn = k0 + n, v0 + n
    mean = s / kn
    scale = np.eye(d) + outer - np.outer(s, s) / kn
    dof = vn - d + 1
    chol = np.linalg.cholesky(scale * (kn + 1) / (kn * dof))
    y = np.linalg.solve(chol, x - mean)
    g = lgamma_array(np.array([(dof + d) / 2, dof / 2]))
    return float(g[0] - g[1] - d / 2 * math.log(dof * math.pi) - np.log(np.diag(chol)).sum() - (dof + d) / 2 * math.log1p(y @ y / dof))


def full_stats(z: DataFrame, dims: list[str]) -> DataFrame:
    """(j, n, s ARRAY, ss ARRAY): counts, sums and products of all pairs of coordinates, combined map-side."""
    pairs = [F.sum(F.col(a) * F.col(b)) for a in dims for b in dims]
    return z.groupBy(F.col("z").alias("j")).agg(F.count(F.lit(1)).alias("n"), F.array(*[F.sum(d).cast("double") for d in dims]).alias("s"), F.array(*[x.cast("double") for x in pairs]).alias("ss"))


def _full_arrays(z: DataFrame, dims: list[str], k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    d = len(dims)
    n, s, ss = np.zeros(k), np.zeros((k, d)), np.zeros((k, d, d))
    for r in full_stats(z, dims).collect():  # k rows
        n[r["j"]], s[r["j"]], ss[r["j"]] = r["n"], r["s"], np.reshape(r["ss"], (d, d))
    return n, s, ss


def _log_full(x: np.ndarray, z: np.ndarray, n: np.ndarray, s: np.ndarray, ss: np.ndarray, k0: float = 0.1, v0: float | None = None) -> np.ndarray:
    """(rows, k): log predictives with a full covariance, every row's own component taken without the row."""
    (rows, d), k = x.shape, len(n)
    v0 = v0 or d + 2.0
    out = np.empty((rows, k))

    def student(y: np.ndarray, cn, cs, css) -> np.ndarray:
        kn, dof = k0 + cn, v0 + cn - d + 1
        mean = cs / kn[:, None]
        scale = np.eye(d) + css - cs[:, :, None] * cs[:, None, :] / kn[:, None, None]
        chol = np.linalg.cholesky(scale * ((kn + 1) / (kn * dof))[:, None, None])
        r = np.linalg.solve(chol, (y - mean)[:, :, None])[:, :, 0]
        g = lgamma_array((dof + d) / 2) - lgamma_array(dof / 2)
        return g - d / 2 * np.log(dof * math.pi) - np.log(np.diagonal(chol, axis1=1, axis2=2)).sum(1) - (dof + d) / 2 * np.log1p((r * r).sum(1) / dof)

    for j in range(k):
        kn, dof = k0 + n[j], v0 + n[j] - d + 1
        chol = np.linalg.cholesky((np.eye(d) + ss[j] - np.outer(s[j], s[j]) / kn) * (kn + 1) / (kn * dof))
        r = np.linalg.solve(chol, (x - s[j] / kn).T)
        g = lgamma_array(np.array([(dof + d) / 2, dof / 2]))
        out[:, j] = g[0] - g[1] - d / 2 * math.log(dof * math.pi) - np.log(np.diag(chol)).sum() - (dof + d) / 2 * np.log1p((r * r).sum(0) / dof)
        own = np.flatnonzero(z == j)
        step = max(1, (1 << 21) // (d * d))  # matrices of a step hold 16 MB
        for i in range(0, len(own), step):
            at = own[i : i + step]
            y = x[at]
            out[at, j] = student(y, np.full(len(at), n[j] - 1), s[j] - y, ss[j] - y[:, :, None] * y[:, None, :])
    return out


def _drawn(logs: np.ndarray, u: np.ndarray) -> np.ndarray:
    p = np.cumsum(np.exp(logs - logs.max(1, keepdims=True)), 1)
    return np.minimum((p <= (u * p[:, -1])[:, None]).sum(1), logs.shape[1] - 1).astype(np.int32)


def _redraw(z: DataFrame, dims: list[str], logs, seed: int, epoch: int) -> DataFrame:
    """(id, x.., z) with z drawn from logs(x, z) in Arrow batches."""
    others = [c for c in z.columns if c != "z"]

    def run(batches):
        for b in batches:
            t = pa.Table.from_batches([b])
            x = np.stack([t.column(d).to_numpy() for d in dims], 1).astype(float)
            zs = _drawn(logs(x, t.column("z").to_numpy()), t.column("_u").to_numpy()) if len(x) else np.zeros(0, np.int32)
            yield pa.RecordBatch.from_arrays([*[b.column(b.schema.get_field_index(c)) for c in others], pa.array(zs)], [*others, "z"])

    from pyspark.sql.types import IntegerType, StructField, StructType

    schema = StructType([*[z.schema[c] for c in others], StructField("z", IntegerType())])
    return z.withColumn("_u", uniform(seed, epoch, "id")).mapInArrow(run, schema)


def sweep_full(z: DataFrame, dims: list[str], k: int, seed: int = 3, epoch: int = 1) -> DataFrame:
    """Collapsed sweep with a full covariance integrated out; every point reads the epoch's statistics less itself."""
    n, s, ss = _full_arrays(z, dims, k)
    return _redraw(z, dims, lambda x, at: np.log(n - (at[:, None] == np.arange(k)) + 1.0) + _log_full(x, at, n, s, ss), seed, epoch)


def draw_gaussian(n: float, s: np.ndarray, ss: np.ndarray, rng: np.random.Generator, cov: str = "full", k0: float = 0.1, v0: float | None = None, a0: float = 1.0, b0: float = 1.0) -> tuple[np.ndarray, np.ndarray]:
    """A mean and a covariance from their posterior: normal-inverse-Wishart (``full``) or normal-inverse-gamma by coordinate (``diag``)."""
    d = len(s)
    kn = k0 + n
    mean = s / kn
    if cov == "diag":
        var = (b0 + (np.diag(ss) - s * s / kn) / 2) / rng.standard_gamma(a0 + n / 2, d)
        return mean + rng.standard_normal(d) * np.sqrt(var / kn), np.diag(var)
    if cov != "full":
        raise ValueError(cov)
    vn = (v0 or d + 2.0) + n
    scale = np.eye(d) + ss - np.outer(s, s) / kn
    low = np.tril(rng.standard_normal((d, d)), -1) + np.diag(np.sqrt(rng.chisquare(vn - np.arange(d))))
    root = np.linalg.cholesky(scale) @ np.linalg.inv(low).T  # root root' is inverse Wishart
    return mean + root @ rng.standard_normal(d) / math.sqrt(kn), root @ root.T


def gibbs_gaussian(points: DataFrame, dims: list[str], k: int, epochs: int, cov: str = "full", seed: int = 3, cut=None) -> DataFrame:
    """Alternate drawn means and spreads of k components, and memberships given them; ``cov``: diag or full."""
    z = init_memberships(points, k, seed)
    for epoch in range(1, epochs + 1):
        n, s, ss = _full_arrays(z, dims, k)
        drawn = [draw_gaussian(n[j], s[j], ss[j], np.random.Generator(np.random.Philox(key=[seed * 1_000_003 + epoch, j])), cov) for j in range(k)]
        roots = [(m, np.linalg.cholesky(c)) for m, c in drawn]

        def logs(x: np.ndarray, _: np.ndarray, roots=roots) -> np.ndarray:
            return np.stack([-np.log(np.diag(c)).sum() - 0.5 * (np.linalg.solve(c, (x - m).T) ** 2).sum(0) for m, c in roots], 1)

        z = _redraw(z, dims, logs, seed, epoch)
        if cut is not None:
            z = cut(z)
    return z


def _sweep_rows(x: np.ndarray, z: np.ndarray, k: int, n: np.ndarray, s: np.ndarray, u: np.ndarray, sigma: float, tau: float) -> None:
    """Sequential collapsed updates in place, statistics live."""
    for i in range(len(x)):
        n[z[i]] -= 1
        s[z[i]] -= x[i]
        precision = n / sigma**2 + 1 / tau**2
        var = sigma**2 + 1 / precision
        mean = s / sigma**2 / precision[:, None]
        logs = np.log(n + 1.0) - 0.5 * x.shape[1] * np.log(2 * math.pi * var) - ((x[i] - mean) ** 2).sum(1) / (2 * var)
        p = np.cumsum(np.exp(logs - logs.max()))
        z[i] = min(int(np.searchsorted(p, u[i] * p[-1], "right")), k - 1)
        n[z[i]] += 1
        s[z[i]] += x[i]


def sweep_live(z: DataFrame, dims: list[str], k: int, workers: int, sigma: float = 1.0, tau: float = 10.0, seed: int = 3, epoch: int = 1) -> DataFrame:
    """(id, z): each of ``workers`` groups of points samples with live statistics of its own on top of the frozen rest.

    One worker is the sequential sampler.  A worker's group is streamed in Arrow batches, never held whole.
    """
    stats = component_stats(z, dims).collect()  # k rows
    n0, s0 = np.zeros(k), np.zeros((k, len(dims)))
    for r in stats:
        n0[r["j"]] = r["n"]
        s0[r["j"]] = [r[f"s_{d}"] for d in dims]

    def run(batches):
        n, s = n0.copy(), s0.copy()
        for b in batches:
            t = pa.Table.from_batches([b])
            x = np.stack([t.column(d).to_numpy() for d in dims], 1).astype(float)
            ids, zs = t.column("id").to_numpy(), t.column("z").to_numpy().copy()
            _sweep_rows(x, zs, k, n, s, t.column("u").to_numpy(), sigma, tau)
            yield pa.record_batch([pa.array(ids), pa.array(zs.astype(np.int32))], ["id", "z"])

    rows = z.withColumn("u", uniform(seed, epoch, "id")).repartition(workers, F.xxhash64("id")).sortWithinPartitions("id")
    return rows.select("id", *dims, "z", "u").mapInArrow(run, "id long, z int")


def em_step(points: DataFrame, params: DataFrame, dims: list[str], k: int, sigma: float = 1.0) -> DataFrame:
    """(j, weight, m_*): soft responsibilities and the updated means."""
    j = points.join(F.broadcast(_wide(params, k, [f"m_{d}" for d in dims])))  # one row
    d2 = [sum((F.pow(F.col(d) - F.col(f"m_{d}_{i}"), 2) for d in dims[1:]), F.pow(F.col(dims[0]) - F.col(f"m_{dims[0]}_{i}"), 2)) for i in range(k)]
    t = j.select(*dims, *[F.exp(-x / F.lit(2 * sigma**2)).alias(f"e{i}") for i, x in enumerate(d2)])
    total = sum((F.col(f"e{i}") for i in range(1, k)), F.col("e0"))
    t = t.select(*dims, F.explode(F.array(*[F.struct(F.lit(i).alias("j"), (F.col(f"e{i}") / total).alias("r")) for i in range(k)])).alias("p"))
    return t.groupBy(F.col("p.j").alias("j")).agg(F.sum("p.r").alias("weight"), *[(F.sum(F.col("p.r") * F.col(d)) / F.sum("p.r")).alias(f"m_{d}") for d in dims])


def extend_state(state: DataFrame, points: DataFrame, k: int, seed: int = 3) -> DataFrame:
    """Old assignments and first draws for points that have none yet."""
    fresh = points.join(state.select("id"), "id", "left_anti")
    return state.select("id", "z").unionByName(init_memberships(fresh, k, seed).select("id", "z"))


def moments_of_vectors(points: DataFrame, vector: str) -> DataFrame:
    """The same (i, j, v) for vectors of any one width: matrix products of Arrow batches, summed by cell."""

    def run(batches):
        total = None
        for b in batches:
            column = b.column(0).drop_null()
            if len(column):
                x = np.asarray(column.flatten(), float).reshape(len(column), -1)
                x = np.concatenate([x, np.ones((len(x), 1))], 1)
                total = x.T @ x if total is None else total + x.T @ x
        if total is not None:
            width = len(total) - 1
            i, j = np.tril_indices(width + 1)
            # the column of ones is the last: its row holds sums, its own cell the count
            yield pa.record_batch([pa.array(np.where(i == width, np.where(j == width, -1, j), i).astype(np.int32)), pa.array(np.where(i == width, -1, j).astype(np.int32)), pa.array(total[i, j])], ["i", "j", "v"])

    return points.select(F.col(vector).cast("array<double>")).mapInArrow(run, "i int, j int, v double").groupBy("i", "j").agg(F.sum("v").alias("v"))


def moments(points: DataFrame, dims: list[str]) -> DataFrame:
    """Additive first and second moments (i, j, v); i = j = -1 is the count, j = -1 the sums."""
    cells = [F.struct(F.lit(-1).alias("i"), F.lit(-1).alias("j"), F.count(F.lit(1)).cast("double").alias("v"))]
    for i, d in enumerate(dims):
        cells.append(F.struct(F.lit(i).alias("i"), F.lit(-1).alias("j"), F.sum(d).alias("v")))
        cells += [F.struct(F.lit(i).alias("i"), F.lit(j).alias("j"), F.sum(F.col(d) * F.col(dims[j])).alias("v")) for j in range(i + 1)]
    return points.agg(F.array(*cells).alias("c")).select(F.inline("c"))
