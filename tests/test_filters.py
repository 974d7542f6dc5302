"""Filters that resample, models from tables, full covariances and learned priors."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from latentspark.functions.udtf import _u
from latentspark.operators import chain as C, lda, metrics, mixture as M

SCALE = 1 << 40


def plain_filter(key, obs, n, threshold, seed, m, paths):
    """The resampling filter with the prior proposal, particle by particle."""
    p, w, ll, r = [[] for _ in range(n)], [0.0] * n, 0.0, 0
    for t, b in enumerate(obs):
        for i in range(n):
            prior = m.init if t == 0 else m.trans[p[i][-1]]
            q = [math.floor(x * SCALE) for x in prior]
            run, z, u = 0, len(q) - 1, _u(seed, 0, key, i, t)
            for k, x in enumerate(q[:-1]):
                run += x
                if run > u * sum(q):
                    z = k
                    break
            p[i] = p[i] + [z] if paths else [z]
            w[i] += math.log(m.emit[z][b])
        top = max(w)
        e = [math.exp(x - top) for x in w]
        if sum(e) ** 2 < threshold * n * sum(x * x for x in e):
            u, run, i, out = _u(seed, 1, key, t), e[0] / sum(e), 0, []
            for j in range(n):
                while run <= (j + u) / n and i < n - 1:
                    i += 1
                    run += e[i] / sum(e)
                out.append(p[i])
            ll += top + math.log(sum(e) / n)
            p, w, r = out, [0.0] * n, r + 1
    top = max(w)
    return ll + top + math.log(sum(math.exp(x - top) for x in w) / n), r, p


@pytest.mark.parametrize("paths", [False, True])
def test_resampling_filter_equals_a_plain_one(spark, paths):
    obs = {1: [0, 3, 1, 4, 2, 0, 0, 1], 2: [2], 3: []}
    frame = spark.createDataFrame(list(obs.items()), "key int, obs array<int>")
    got = {r["key"]: r for r in C.resampled_particles(frame, 6, "prior", 0.9, keep_paths=paths).collect()}
    for key, o in obs.items():
        ll, r, p = plain_filter(key, o, 6, 0.9, 5, C.EXAMPLE, paths)
        assert got[key]["log_evidence"] == pytest.approx(ll) and got[key]["resamplings"] == r
        assert [list(x) for x in got[key]["states"]] == p
    assert got[1]["resamplings"] > 0


def test_evidence_of_resampling_filters_nears_the_exact_one(spark):
    frame = spark.createDataFrame([(1, [0, 3, 1, 4, 2, 0, 0, 1, 3, 3, 1, 0])], "key int, obs array<int>")
    exact = frame.select(C.forward(F.col("obs"))["ll"]).first()[0]
    own = lambda prior, e: [F.sqrt(p * x) for p, x in zip(prior, e, strict=True)]
    for proposal in ("posterior", "prior", own):
        assert abs(C.resampled_particles(frame, 400, proposal).first()["log_evidence"] - exact) < 0.25
    assert abs(C.log_evidence(C.particles(frame, 3000, own)).first()["log_evidence"] - exact) < 0.25
    never = C.resampled_particles(frame, 8, "prior", threshold=0.0).first()
    assert never["resamplings"] == 0 and never["log_evidence"] == pytest.approx(C.log_evidence(C.particles(frame, 8, "prior")).first()["log_evidence"])


def test_model_from_tables(spark):
    tables = C.EXAMPLE.to_tables(spark)
    assert C.ChainModel.from_tables(*tables) == C.EXAMPLE
    two = C.ChainModel([0.5, 0.5], [[0.9, 0.1], [0.2, 0.8]], [[0.7, 0.3], [0.1, 0.9]])
    frame = spark.createDataFrame([(1, [0, 1, 1])], "key int, obs array<int>")
    a = np.array(two.init) * np.array(two.emit)[:, 0]
    for b in (1, 1):
        a = a @ np.array(two.trans) * np.array(two.emit)[:, b]
    assert frame.select(C.forward(F.col("obs"), model=two)["ll"]).first()[0] == pytest.approx(math.log(a.sum()))
    with pytest.raises(ValueError):
        C.ChainModel.from_tables(tables[0].where("state = 0"), *tables[1:])
    with pytest.raises(ValueError):
        C.ChainModel.from_tables(*tables, most_cells=4)


def test_batched_predictives_equal_the_single_one():
    rng = np.random.default_rng(0)
    x, z = rng.standard_normal((40, 3)), rng.integers(0, 2, 40)
    n = np.array([(z == j).sum() for j in range(3)], float)
    s = np.stack([x[z == j].sum(0) for j in range(3)])
    ss = np.stack([x[z == j].T @ x[z == j] for j in range(3)])
    got = M._log_full(x, z, n, s, ss)
    for i in range(40):
        for j in range(3):
            own = z[i] == j
            want = M.log_student_full(x[i], n[j] - own, s[j] - own * x[i], ss[j] - own * np.outer(x[i], x[i]))
            assert got[i, j] == pytest.approx(want)


def test_drawn_spreads_have_the_posterior_mean():
    rng = np.random.default_rng(1)
    x = rng.multivariate_normal([1, -1], [[2, 1.2], [1.2, 1]], 50)
    n, s, ss = 50.0, x.sum(0), x.T @ x
    kn = 50.1
    scale = np.eye(2) + ss - np.outer(s, s) / kn
    full = [M.draw_gaussian(n, s, ss, rng) for _ in range(4000)]
    assert np.abs(np.mean([c for _, c in full], 0) - scale / (4 + 50 - 3)).max() < 0.05
    assert np.abs(np.mean([m for m, _ in full], 0) - s / kn).max() < 0.02
    diag = [M.draw_gaussian(n, s, ss, rng, "diag") for _ in range(4000)]
    assert np.abs(np.mean([np.diag(c) for _, c in diag], 0) - (1 + (np.diag(ss) - s * s / kn) / 2) / 25).max() < 0.05


def test_full_covariances_separate_what_spheres_cannot(spark):
    rng = np.random.default_rng(2)
    truth = rng.integers(0, 2, 300)
    wide = np.array([[9, 8.8], [8.8, 9]])
    x = np.where(truth[:, None] == 0, rng.multivariate_normal([0, 3], wide, 300), rng.multivariate_normal([0, -3], wide, 300))
    frame = spark.createDataFrame([(i, float(a), float(b)) for i, (a, b) in enumerate(x)], "id long, x double, y double").cache()

    def purity(z) -> float:
        got = np.array([r["z"] for r in z.orderBy("id").collect()])
        return max((got == truth).mean(), (got != truth).mean())

    cut = lambda df: df.checkpoint()
    z = M.gibbs_gaussian(frame, ["x", "y"], 2, 25, cut=cut)
    assert purity(z) > 0.9
    assert purity(cut(M.sweep_full(z, ["x", "y"], 2, epoch=99))) > 0.9
    empty = M.sweep_full(z.where("id < 0"), ["x", "y"], 2)
    assert empty.count() == 0 and empty.columns == ["id", "x", "y", "z"]


def test_learned_prior_and_stop_by_likelihood(spark):
    rows = [(d % 2, d, [3 * (d % 3) + i % 3 for i in range(12)], [(d + i) % 3 for i in range(12)]) for d in range(30)]
    local = spark.createDataFrame(rows, "bucket int, doc_id long, words array<int>, z array<int>")
    alpha, seen = [0.1, 0.1, 0.1], []
    end, _ = lda.fit(local, 3, 9, 6, cut=lambda df: df.checkpoint(), trace=lambda *a: seen.append(a[0]), alpha=alpha, learn_alpha=True, tol=0.05)
    assert alpha != [0.1, 0.1, 0.1] and min(alpha) > 0 and 3 <= len(seen) <= 6
    ndk, nwk = lda.doc_counts(end), lda.long_counts(end)
    same = [metrics.topic_log_lik(nwk, ndk, 9, 3, a).first()[0] for a in (0.1, [0.1] * 3)]
    assert same[0] == pytest.approx(same[1])
    with pytest.raises(ValueError):
        lda.fit(local, 3, 9, 1, cut=lambda df: df, learn_alpha=True)
