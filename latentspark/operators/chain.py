"""Hidden chains: exact recursions and particle filters over each key's ordered observations.

A key's observations are one ordered array and every recursion is a fold over it, so keys are
independent rows and nothing is collected.  Keys longer than a row should hold are folded in chunks
with the carried state (``forward`` takes a start distribution for that).
"""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window as W, functions as F

from latentspark.functions.rng import scaled, pick, uniform

SYMBOLS = ["click", "error", "purchase", "signup", "view"]
# Fixed values of the example chain: start, transitions and emissions over SYMBOLS.
INIT = [0.5, 0.3, 0.2]
TRANS = [[0.8, 0.15, 0.05], [0.1, 0.7, 0.2], [0.25, 0.25, 0.5]]
EMIT = [[0.4, 0.1, 0.2, 0.1, 0.2], [0.1, 0.4, 0.1, 0.3, 0.1], [0.2, 0.1, 0.3, 0.1, 0.3]]


@dataclass(frozen=True)
class ChainModel:
    """Start, transitions (from, to) and emissions (state, symbol) of a discrete chain."""

    init: list[float]
    trans: list[list[float]]
    emit: list[list[float]]

    @property
    def states(self) -> int:
        return len(self.init)

    @staticmethod
    def from_tables(init: DataFrame, trans: DataFrame, emit: DataFrame, most_cells: int = 100_000) -> ChainModel:
        """From (state, p), (state, next, p) and (state, symbol, p), all numbered from 0; cells without a row are 0.

        A model is a parameter, not data: more than ``most_cells`` rows in one table are an error.
        """
        a, t, e = ([tuple(r) for r in df.limit(most_cells + 1).collect()] for df in (init.select("state", "p"), trans.select("state", "next", "p"), emit.select("state", "symbol", "p")))
        if max(len(a), len(t), len(e)) > most_cells:
            raise ValueError(f"a model table has more than {most_cells} rows")
        n, m = 1 + max(r[0] for r in a + t + e), 1 + max(r[1] for r in e)
        model = ChainModel([0.0] * n, [[0.0] * n for _ in range(n)], [[0.0] * m for _ in range(n)])
        for s, p in a:
            model.init[s] = float(p)
        for rows, into in ((t, model.trans), (e, model.emit)):
            for i, j, p in rows:
                into[i][j] = float(p)
        for row in (model.init, *model.trans, *model.emit):
            if abs(sum(row) - 1) > 1e-6 or min(row) < 0:
                raise ValueError("a row of the model is no distribution")
        return model

    def to_tables(self, spark) -> tuple[DataFrame, DataFrame, DataFrame]:
        cells = lambda m: [(i, j, float(p)) for i, r in enumerate(m) for j, p in enumerate(r)]
        return (
            spark.createDataFrame([(i, float(p)) for i, p in enumerate(self.init)], "state int, p double"),
            spark.createDataFrame(cells(self.trans), "state int, next int, p double"),
            spark.createDataFrame(cells(self.emit), "state int, symbol int, p double"),
        )


EXAMPLE = ChainModel(INIT, TRANS, EMIT)


def symbol(event_type: Column, symbols: list[str]) -> Column:
    """Index of a symbol from 0."""
    return (F.array_position(F.array(*[F.lit(s) for s in symbols]), event_type) - 1).cast("int")


def chains(events: DataFrame, symbols: list[str], key: str = "user_id") -> DataFrame:
    """(key, obs ARRAY<INT>) in order of time and event."""
    packed = F.array_sort(F.collect_list(F.struct("ts", "event_id", symbol(F.col("event_type"), symbols).alias("b"))))
    return events.groupBy(F.col(key).alias("key")).agg(packed.alias("p")).select("key", F.col("p.b").alias("obs"))


def _lit(values: list[float]) -> Column:
    return F.array(*[F.lit(float(v)) for v in values])


def _emit(model: ChainModel, k: int, b: Column) -> Column:
    return F.get(_lit(model.emit[k]), b)


def _sum(xs: list[Column]) -> Column:
    out = xs[0]
    for x in xs[1:]:
        out = out + x
    return out


def forward(obs: Column, start: list[float] | None = None, model: ChainModel = EXAMPLE) -> Column:
    """Struct (a: final filter, ll: log-likelihood) of the discrete forward recursion; t = 0 uses ``start`` itself."""
    first = F.struct(_lit(start or model.init).alias("a"), F.lit(0.0).alias("ll"), F.lit(0).alias("t"))

    def step(acc: Column, b: Column) -> Column:
        prior = lambda k: F.when(acc["t"] == 0, F.get(acc["a"], F.lit(k))).otherwise(_sum([F.get(acc["a"], F.lit(j)) * model.trans[j][k] for j in range(model.states)]))
        f = [prior(k) * _emit(model, k, b) for k in range(model.states)]
        c = _sum(f)
        return F.struct(F.array(*[x / c for x in f]).alias("a"), (acc["ll"] + F.log(c)).alias("ll"), (acc["t"] + 1).alias("t"))

    return F.aggregate(obs, first, step)


def filters(obs: Column, start: list[float] | None = None, model: ChainModel = EXAMPLE) -> Column:
    """Array of the filtered distributions at every step."""
    first = F.struct(_lit(start or model.init).alias("a"), F.array().cast("array<array<double>>").alias("out"))

    def step(acc: Column, b: Column) -> Column:
        prior = lambda k: F.when(F.size(acc["out"]) == 0, F.get(acc["a"], F.lit(k))).otherwise(_sum([F.get(acc["a"], F.lit(j)) * model.trans[j][k] for j in range(model.states)]))
        f = [prior(k) * _emit(model, k, b) for k in range(model.states)]
        c = _sum(f)
        a = F.array(*[x / c for x in f])
        return F.struct(a.alias("a"), F.concat(acc["out"], F.array(a)).alias("out"))

    return F.aggregate(obs, first, step, lambda acc: acc["out"])


def smooth(obs: Column, model: ChainModel = EXAMPLE) -> Column:
    """Array of smoothed distributions: forward filters met by a backward fold."""
    back = F.reverse(F.arrays_zip(filters(obs, model=model).alias("a"), obs.alias("b")))
    first = F.struct(F.array().cast("array<array<double>>").alias("out"), _lit([1.0] * model.states).alias("m"))

    def step(acc: Column, x: Column) -> Column:
        g = [F.get(x["a"], F.lit(k)) * F.get(acc["m"], F.lit(k)) for k in range(model.states)]
        g = F.array(*[v / _sum(g) for v in g])
        e = [_emit(model, k, x["b"]) * F.get(acc["m"], F.lit(k)) for k in range(model.states)]
        m = [_sum([model.trans[j][k] * e[k] for k in range(model.states)]) for j in range(model.states)]
        m = F.array(*[v / _sum(m) for v in m])
        return F.struct(F.concat(F.array(g), acc["out"]).alias("out"), m.alias("m"))

    return F.aggregate(back, first, step, lambda acc: acc["out"])


Proposal = str | Callable[[list[Column], list[Column]], list[Column]]


def _let(x: Column, f: Callable[[Column], Column]) -> Column:
    """f(x) with x evaluated once."""
    return F.get(F.transform(F.array(x), f), F.lit(0))


def _move(model: ChainModel, t: Column, last: Column, b: Column, u: Column, proposal: Proposal) -> tuple[Column, Column]:
    """The proposed state and the factor that it brings to the weight."""
    prior = [F.when(t == 0, F.lit(float(model.init[k]))).otherwise(F.get(_lit([row[k] for row in model.trans]), last)) for k in range(model.states)]
    e = [_emit(model, k, b) for k in range(model.states)]
    if callable(proposal):
        q = proposal(prior, e)
        z = pick([scaled(x) for x in q], u)
        return z, F.get(F.array(*[x * y * _sum(q) / w for x, y, w in zip(prior, e, q, strict=True)]), z)
    if proposal == "posterior":
        f = [p * x for p, x in zip(prior, e, strict=True)]
        return pick([scaled(x) for x in f], u), _sum(f)
    if proposal == "prior":
        z = pick([scaled(x) for x in prior], u)
        return z, F.get(F.array(*e), z)
    if proposal == "uniform":
        z = F.floor(u * model.states).cast("int")
        return z, F.get(F.array(*e), z) * F.get(F.array(*prior), z) * model.states
    raise ValueError(proposal)


def particles(chain: DataFrame, n: int, proposal: Proposal = "posterior", seed: int = 5, model: ChainModel = EXAMPLE) -> DataFrame:
    """(key, particle, path ARRAY<INT>, log_w): independent particles without resampling.

    ``posterior`` proposes from the one-step posterior, and the weight grows by the predictive of the
    observation; ``prior`` proposes from the transition, and it grows by the emission; ``uniform``
    proposes evenly, and it grows by emission times transition over the proposal.  A function of the
    prior and the emission of every state that gives positive weights is a proposal of the caller's own.
    """
    rows = chain.withColumn("particle", F.explode(F.sequence(F.lit(0), F.lit(n - 1))))
    first = F.struct(F.array().cast("array<int>").alias("path"), F.lit(0.0).alias("w"))

    def step(acc: Column, b: Column) -> Column:
        t = F.size(acc["path"])
        z, gain = _move(model, t, F.element_at(acc["path"], -1), b, uniform(seed, 0, "key", "particle", t), proposal)
        return F.struct(F.concat(acc["path"], F.array(z.cast("int"))).alias("path"), (acc["w"] + F.log(gain)).alias("w"))

    return rows.withColumn("p", F.aggregate("obs", first, step)).select("key", "particle", F.col("p.path").alias("path"), F.col("p.w").alias("log_w"))


def resampled_particles(chain: DataFrame, n: int, proposal: Proposal = "posterior", threshold: float = 0.5, seed: int = 5, model: ChainModel = EXAMPLE, keep_paths: bool = False) -> DataFrame:
    """(key, log_evidence, resamplings, states ARRAY<ARRAY<INT>>, log_w ARRAY): filters that resample on the way.

    After an observation that leaves an effective size under ``threshold`` of the particles, systematic resampling copies
    whole particle states (with ``keep_paths`` their paths, else their last state) as often as their weights say, and all
    weights start anew.  The filter of a key is one fold that holds n states.  No observations: evidence 1, empty states.
    """
    empty = F.array().cast("array<int>")
    first = F.struct(F.array_repeat(empty, n).alias("p"), F.array_repeat(F.lit(0.0), n).alias("w"), F.lit(0.0).alias("ll"), F.lit(0).alias("t"), F.lit(0).alias("r"))

    def advance(acc: Column, b: Column) -> Column:
        def one(p: Column, i: Column) -> Column:
            def drawn(u: Column) -> Column:
                z, gain = _move(model, acc["t"], F.get(p, F.size(p) - 1), b, u, proposal)
                state = F.array(z.cast("int"))
                return F.struct((F.concat(p, state) if keep_paths else state).alias("p"), (F.get(acc["w"], i) + F.log(gain)).alias("w"))

            return _let(uniform(seed, 0, "key", i, acc["t"]), drawn)

        return F.transform(acc["p"], one)

    def weigh(moved: Column) -> Column:
        top = F.array_max(F.transform(moved, lambda m: m["w"]))
        return _let(top, lambda x: F.struct(x.alias("top"), F.transform(moved, lambda m: F.exp(m["w"] - x)).alias("e")))

    def copied(moved: Column, e: Column, total: Column, u: Column) -> Column:
        begin = F.struct(F.lit(0.0).alias("run"), F.array().cast("array<array<int>>").alias("out"))

        def child(a: Column, x: Column) -> Column:
            run = a["run"] + x["e"] / total
            times = F.greatest(F.ceil(run * n - u) - F.ceil(a["run"] * n - u), F.lit(0)).cast("int")
            return F.struct(run.alias("run"), F.concat(a["out"], F.array_repeat(x["p"], times)).alias("out"))

        pairs = F.zip_with(moved, e, lambda m, x: F.struct(m["p"].alias("p"), x.alias("e")))
        out = F.aggregate(pairs, begin, child, lambda a: a["out"])
        # the last running share may miss one by a rounding: the last particle fills up
        return F.slice(F.concat(out, F.array_repeat(F.element_at(moved, -1)["p"], n)), 1, n)

    def step(acc: Column, b: Column) -> Column:
        def settle(moved: Column) -> Column:
            def with_weights(g: Column) -> Column:
                total = F.aggregate(g["e"], F.lit(0.0), lambda a, x: a + x)
                square = F.aggregate(g["e"], F.lit(0.0), lambda a, x: a + x * x)

                def decide(s: Column) -> Column:
                    few = s["total"] * s["total"] < F.lit(threshold * n) * s["square"]
                    keep, lost = F.transform(moved, lambda m: m["p"]), F.transform(moved, lambda m: m["w"])
                    return F.struct(
                        F.when(few, copied(moved, g["e"], s["total"], uniform(seed, 1, "key", acc["t"]))).otherwise(keep).alias("p"),
                        F.when(few, F.array_repeat(F.lit(0.0), n)).otherwise(lost).alias("w"),
                        F.when(few, acc["ll"] + g["top"] + F.log(s["total"] / n)).otherwise(acc["ll"]).alias("ll"),
                        (acc["t"] + 1).alias("t"),
                        (acc["r"] + few.cast("int")).alias("r"),
                    )

                return _let(F.struct(total.alias("total"), square.alias("square")), decide)

            return _let(weigh(moved), with_weights)

        return _let(advance(acc, b), settle)

    f = chain.select("key", F.aggregate("obs", first, step).alias("f"))
    top = F.array_max("f.w")
    rest = top + F.log(F.aggregate("f.w", F.lit(0.0), lambda a, x: a + F.exp(x - top)) / n)
    return f.select("key", (F.col("f.ll") + rest).alias("log_evidence"), F.col("f.r").alias("resamplings"), F.col("f.p").alias("states"), F.col("f.w").alias("log_w"))


def single_particle(chain: DataFrame, seed: int = 5, model: ChainModel = EXAMPLE) -> DataFrame:
    """(key, t, state): one draw of each stage given the past; weights are never needed."""
    p = particles(chain, 1, "posterior", seed, model)
    return p.select("key", F.posexplode("path").alias("t", "state"))


def log_evidence(p: DataFrame) -> DataFrame:
    """(key, log_evidence): log of the mean weight."""
    top = F.max("log_w").over(W.partitionBy("key"))
    return p.withColumn("_e", F.exp(F.col("log_w") - top)).withColumn("_t", top).groupBy("key").agg((F.max("_t") + F.log(F.avg("_e"))).alias("log_evidence"))


def resample(p: DataFrame, scheme: str = "systematic", seed: int = 5, threshold: float = 1.0) -> DataFrame:
    """(key, slot, parent): parents of the next generation where the effective size is under ``threshold`` of the particles.

    The draw is a range join of a grid (or of one uniform each) with the running weights of the key.
    """
    w = W.partitionBy("key")
    t = p.withColumn("_w", F.exp(F.col("log_w") - F.max("log_w").over(w)))
    t = t.withColumn("_share", F.col("_w") / F.sum("_w").over(w)).withColumn("_n", F.count(F.lit(1)).over(w)).withColumn("_ess", 1 / F.sum(F.col("_share") * F.col("_share")).over(w))
    hi = F.sum("_share").over(w.orderBy("particle").rowsBetween(W.unboundedPreceding, W.currentRow))
    t = t.withColumn("_hi", hi).withColumn("_last", F.row_number().over(w.orderBy(F.desc("particle"))) == 1)
    t = t.withColumn("_lo", F.coalesce(F.lag("_hi").over(w.orderBy("particle")), F.lit(0.0)))
    slots = t.select("key", F.col("particle").alias("slot"), "_n").withColumn(
        "_at", (F.col("slot") + uniform(seed, 1, "key")) / F.col("_n") if scheme == "systematic" else uniform(seed, 1, "key", "slot")
    ).drop("_n")
    need = F.col("_ess") < threshold * F.col("_n") + 1e-9
    joined = slots.join(t.select("key", "particle", "_lo", "_hi", "_last", need.alias("_need")), "key").where((F.col("_at") >= F.col("_lo")) & ((F.col("_at") < F.col("_hi")) | F.col("_last")))
    return joined.select("key", "slot", F.when(F.col("_need"), F.col("particle")).otherwise(F.col("slot")).alias("parent"))


def chain_log_joint(steps: DataFrame, model: ChainModel = EXAMPLE) -> DataFrame:
    """(key, log_joint) of (key, t, state, b): start, transitions and emissions."""
    last = F.lag("state").over(W.partitionBy("key").orderBy("t"))
    table = F.array(*[_lit(r) for r in model.trans])
    prior = F.when(last.isNull(), F.get(_lit(model.init), F.col("state"))).otherwise(F.get(F.get(table, last), F.col("state")))
    emit = F.get(F.get(F.array(*[_lit(r) for r in model.emit]), F.col("state")), F.col("b"))
    return steps.withColumn("_l", F.log(prior) + F.log(emit)).groupBy("key").agg(F.sum("_l").alias("log_joint"))


def forgetting(chain: DataFrame, other: list[float], model: ChainModel = EXAMPLE) -> DataFrame:
    """(key, t, tv): distance of two filters that start apart and see the same observations."""
    j = chain.select("key", F.arrays_zip(filters(F.col("obs"), model=model).alias("a"), filters(F.col("obs"), other, model).alias("b")).alias("z"))
    j = j.select("key", F.posexplode("z").alias("t", "z"))
    return j.select("key", "t", (_sum([F.abs(F.get(F.col("z.a"), F.lit(k)) - F.get(F.col("z.b"), F.lit(k))) for k in range(model.states)]) / 2).alias("tv"))


def kalman(series: Column, q: float = 1.0, r: float = 4.0, p0: float = 100.0) -> Column:
    """Array of (m, v, ll) of a local-level filter over an array of observations."""
    first = F.struct(F.lit(0.0).alias("m"), F.lit(p0).alias("v"), F.lit(0.0).alias("ll"), F.array().cast("array<struct<m:double,v:double,ll:double>>").alias("out"))

    def step(acc: Column, y: Column) -> Column:
        pred = acc["v"] + q
        s = pred + r
        m = acc["m"] + pred / s * (y - acc["m"])
        v = pred - pred * pred / s
        ll = acc["ll"] - 0.5 * (F.log(F.lit(2 * math.pi) * s) + F.pow(y - acc["m"], 2) / s)
        return F.struct(m.alias("m"), v.alias("v"), ll.alias("ll"), F.concat(acc["out"], F.array(F.struct(m.alias("m"), v.alias("v"), ll.alias("ll")))).alias("out"))

    return F.aggregate(series, first, step, lambda a: a["out"])


def spread(chain: DataFrame, sizes: list[int], proposal: Proposal = "posterior", seed: int = 5, model: ChainModel = EXAMPLE) -> DataFrame:
    """(particles, mean_sd, mean_error): how far evidence estimates vary over particles, by their number."""
    exact = chain.select("key", forward(F.col("obs"), model=model)["ll"].alias("ll"))
    out = None
    for n in sizes:
        p = particles(chain, n, proposal, seed, model)
        sd = p.groupBy("key").agg(F.coalesce(F.stddev_samp("log_w"), F.lit(0.0)).alias("sd"))
        e = log_evidence(p).join(exact, "key").join(sd, "key").agg(F.avg("sd").alias("mean_sd"), F.avg(F.abs(F.col("log_evidence") - F.col("ll"))).alias("mean_error")).select(F.lit(n).alias("particles"), "mean_sd", "mean_error")
        out = e if out is None else out.unionByName(e)
    return out


def resampled_spread(chain: DataFrame, sizes: list[int], proposal: Proposal = "posterior", threshold: float = 0.5, seed: int = 5, model: ChainModel = EXAMPLE) -> DataFrame:
    """(particles, mean_resamplings, mean_error): the same error for filters that resample."""
    exact = chain.select("key", forward(F.col("obs"), model=model)["ll"].alias("ll"))
    out = None
    for n in sizes:
        e = resampled_particles(chain, n, proposal, threshold, seed, model).join(exact, "key")
        e = e.agg(F.avg("resamplings").alias("mean_resamplings"), F.avg(F.abs(F.col("log_evidence") - F.col("ll"))).alias("mean_error")).select(F.lit(n).alias("particles"), "mean_resamplings", "mean_error")
        out = e if out is None else out.unionByName(e)
    return out
