"""Samplers against enumeration, equivalences and recovery of planted truth."""

import itertools
import math
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from latentspark.functions.udtf import _u
from latentspark.operators import chain as C, lda, mixture as M, model, sync as S
from latentspark.operators.groups import check_group
from latentspark.operators.snapshot import materialiser


def joint(docs, z, k, v, alpha, beta):
    """Log of the collapsed joint for tiny corpora."""
    nwk, nk, out = Counter(), Counter(), 0.0
    for d, ws in enumerate(docs):
        ndk = Counter()
        for i, w in enumerate(ws):
            t = z[d][i]
            ndk[t] += 1
            nwk[w, t] += 1
            nk[t] += 1
        out += sum(math.lgamma(n + alpha) - math.lgamma(alpha) for n in ndk.values())
    out += sum(math.lgamma(n + beta) - math.lgamma(beta) for n in nwk.values())
    return out + sum(math.lgamma(v * beta) - math.lgamma(n + v * beta) for n in nk.values())


@pytest.mark.parametrize("sample", [lda._sample_doc, lda._sample_doc_sparse])
def test_sequential_sampler_has_the_enumerated_posterior(sample):
    docs, k, v, alpha, beta = [[0, 0, 1], [1, 2]], 2, 3, 0.5, 0.5
    exact = {}
    for flat in itertools.product(range(k), repeat=5):
        exact[flat] = math.exp(joint(docs, [flat[:3], flat[3:]], k, v, alpha, beta))
    total = sum(exact.values())
    rng = np.random.default_rng(1)
    z = [np.zeros(3, int), np.zeros(2, int)]
    rows, totals = np.zeros((v, k)), np.zeros(k)
    for d, ws in enumerate(docs):
        for w in ws:
            rows[w, 0] += 1
            totals[0] += 1
    seen = Counter()
    n = 12000
    for _ in range(n):
        for d, ws in enumerate(docs):
            sample(np.array(ws), z[d], rows, totals, rng.random(len(ws)), np.full(k, alpha), beta, v * beta)
        seen[(*z[0].tolist(), *z[1].tolist())] += 1
    assert max(abs(seen[f] / n - p / total) for f, p in exact.items()) < 0.02
    assert rows.min() >= 0 and rows.sum() == totals.sum() == 5


def tiny(spark, n_docs=24, k=3):
    rows = []
    for d in range(n_docs):
        for p in range(12):
            t = d % k if _u(1, d, p) < 0.9 else int(_u(2, d, p) * k)
            rows.append((d, p, t * 4 + int(_u(3, d, p) * 4)))
    return spark.createDataFrame(rows, "doc_id long, pos int, word_id int")


def test_one_bucket_equals_sequential_and_deltas_add_up(spark):
    z = lda.init_topics(tiny(spark), 3).persist()
    counts = lda.count_word_topic(z)
    one = lda.sweep_replica(lda.to_local(z, 1), lda.word_rows(counts, 3), lda.count_topic(z), 3, 12, 1).toPandas()
    docs = {r["doc_id"]: (r["words"], list(r["z"])) for r in lda.to_local(z, 1).collect()}
    rows, totals = np.zeros((12, 3)), np.zeros(3)
    for r in counts.collect():
        rows[r["word_id"], r["topic"]] += r["n"]
        totals[r["topic"]] += r["n"]
    for d in sorted(docs):
        words, zs = docs[d]
        new = np.array(zs)
        lda._sample_doc(np.array(words), new, rows, totals, lda._site_uniform(7, 1, d, len(new)), np.full(3, lda.ALPHA), lda.BETA, 12 * lda.BETA)
        assert list(one[(one.kind == 0) & (one.doc_id == d)].z.iloc[0]) == new.tolist()
    swept = lda.sweep_replica(lda.to_local(z, 4), lda.word_rows(counts, 3), lda.count_topic(z), 3, 12, 1).persist()
    after = {(r["word_id"], r["topic"]): r["n"] for r in lda.apply_deltas(counts, swept).collect()}
    rebuilt = {(r["word_id"], r["topic"]): r["n"] for r in lda.long_counts(lda.new_local(lda.to_local(z, 4), swept)).collect()}
    assert after == rebuilt and sum(after.values()) == 24 * 12


def test_frozen_sweep_does_not_depend_on_partitions_and_array_form_agrees(spark):
    z = lda.init_topics(tiny(spark), 3)
    key = ["doc_id", "pos"]
    a = lda.sweep_frozen(z, 3, 12, 1).orderBy(key).collect()
    b = lda.sweep_frozen(z.repartition(7), 3, 12, 1).orderBy(key).collect()
    totals = {r["topic"]: r["n"] for r in lda.count_topic(z).collect()}
    c = lda.sweep_frozen_arrays(z, 3, lda.word_rows(lda.count_word_topic(z), 3), [totals[t] for t in range(3)], 12, 1).select(*z.columns).orderBy(key).collect()
    assert [tuple(r) for r in a] == [tuple(r) for r in b] == [tuple(r) for r in c]


def test_planted_topics_are_found_and_likelihood_rises(spark):
    local = lda.to_local(lda.init_topics(tiny(spark), 3), 2)
    values = []
    cut = materialiser(spark)

    def trace(epoch, now, counts):
        docs = [(list(r["words"]), list(r["z"])) for r in now.orderBy("doc_id").collect()]
        values.append(joint([w for w, _ in docs], [z for _, z in docs], 3, 12, lda.ALPHA, lda.BETA))

    local, _ = lda.fit(local, 3, 12, 10, 1, cut, trace)
    assert values[-1] > values[0]
    main = {r["doc_id"]: Counter(r["z"]).most_common(1)[0][0] for r in local.collect()}
    groups = [Counter(main[d] for d in main if d % 3 == t).most_common(1)[0] for t in range(3)]
    assert len({g for g, _ in groups}) == 3 and sum(n for _, n in groups) >= 20
    assert not lda.stop_when([1.0, 2.0, 3.0]) and lda.stop_when([1.0, 1.0, 1.0])


def test_mixture_recovers_planted_centres(spark):
    rows = []
    for i in range(400):
        t = int(_u(5, 0, i) * 2)
        r = math.sqrt(-2 * math.log(1 - _u(5, 1, i))) * math.cos(2 * math.pi * _u(5, 2, i))
        rows.append((i, 6.0 * t + r, t))
    pts = spark.createDataFrame(rows, "id long, x double, truth int")
    cut = materialiser(spark)
    for z in (M.gibbs(pts.drop("truth"), ["x"], 2, 8, cut=cut), M.gibbs(pts.drop("truth"), ["x"], 2, 8, mode="map", cut=cut)):
        n = {(r["z"], r["truth"]): r["n"] for r in z.join(pts.select("id", "truth"), "id").groupBy("z", "truth").agg(F.count(F.lit(1)).alias("n")).collect()}
        assert max(n.get((0, 0), 0) + n.get((1, 1), 0), n.get((0, 1), 0) + n.get((1, 0), 0)) > 0.97 * 400
    start = M.init_memberships(pts.drop("truth"), 2)
    for workers in (1, 4):
        z = start
        for e in range(4):
            z = cut(M.sweep_live(z, ["x"], 2, workers, epoch=e + 1).join(pts.select("id", "x"), "id"))
        s = {r["z"]: r["m"] for r in z.groupBy("z").agg(F.avg("x").alias("m")).collect()}
        assert sorted(s.values()) == pytest.approx([0, 6], abs=0.5)


def test_full_covariance_predictive_integrates_to_one():
    rng = np.random.default_rng(0)
    x = rng.normal(size=(20, 1))
    grid = np.linspace(-60, 60, 6001)
    p = [math.exp(M.log_student_full(np.array([g]), 20, x.sum(0), x.T @ x)) for g in grid]
    assert np.trapezoid(p, grid) == pytest.approx(1, abs=1e-3)


def test_particles_against_exact_inference(spark):
    obs = [[0, 2, 1, 4], [3, 3, 0]]
    frame = spark.createDataFrame(list(enumerate(obs)), "key long, obs array<int>")
    exact, smooth = {}, {}
    for key, bs in enumerate(obs):
        total, per = 0.0, np.zeros((len(bs), 3))
        for path in itertools.product(range(3), repeat=len(bs)):
            p = C.INIT[path[0]] * C.EMIT[path[0]][bs[0]]
            for i in range(1, len(bs)):
                p *= C.TRANS[path[i - 1]][path[i]] * C.EMIT[path[i]][bs[i]]
            total += p
            for i, s in enumerate(path):
                per[i, s] += p
        exact[key], smooth[key] = math.log(total), per / total
    got = {r["key"]: r for r in frame.select("key", C.forward(F.col("obs"))["ll"].alias("ll"), C.smooth(F.col("obs")).alias("s")).collect()}
    for key in exact:
        assert got[key]["ll"] == pytest.approx(exact[key]) and np.allclose(got[key]["s"], smooth[key])
    for proposal, tol in (("posterior", 0.1), ("prior", 0.15), ("uniform", 0.3)):
        e = {r["key"]: r["log_evidence"] for r in C.log_evidence(C.particles(frame, 3000, proposal)).collect()}
        assert all(abs(e[k] - exact[k]) < tol for k in exact)
    p = C.particles(frame, 8)
    none = C.resample(p, threshold=0.0).where("slot <> parent").count()
    assert none == 0 and C.resample(p, "multinomial").count() == 16


def test_groups_and_model_plugin(spark):
    samples = [1.0, 2.5, 4.0]
    assert check_group(lambda a, b: a + b, lambda a: -a, 0.0, samples)
    assert check_group(lambda a, b: a * b, lambda a: 1 / a, 1.0, samples, math.isclose)
    assert not check_group(max, lambda a: a, 0.0, samples) and not check_group(lambda a, b: (a + b) / 2, lambda a: -a, 0.0, samples)

    def sample(r, z, state, u):
        w = [(state[2 * c] + 1) * (state[2 * c + 1] + 1 if r["heads"] else state[2 * c] - state[2 * c + 1] + 1) / (state[2 * c] + 2) for c in (0, 1)]
        return int(u * sum(w) >= w[0])

    def part(r, z):
        s = np.zeros(4)
        s[2 * z] += 1
        s[2 * z + 1] += r["heads"]
        return s

    spec = model.ModelSpec("coins", 4, ["coin"], ["bias"], sample, part, [("bias", "record"), ("coin", "record")])
    assert "coins" in spec.describe()
    data = spark.createDataFrame([(i, i % 2) for i in range(60)], "id long, heads int")
    z, state = model.fit(spec, data, 3)
    assert state[0] + state[2] == 60 and state[1] + state[3] == 30 and z.count() == 60
    with pytest.raises(ValueError):
        model.ModelSpec("bad", 1, ["a", "b"], ["g"], sample, part, [("a", "b")]).check()


def test_delta_protocol_ends_where_the_locked_store_does(spark):
    u = spark.createDataFrame([(i, i % 3, i % 5, float(i % 7), i % 4) for i in range(200)], "seq long, client int, key long, amount double, round int")
    master = spark.createDataFrame([(k, 0.0) for k in range(6)], "key long, val double")
    replica = S.open_replicas(master, u.select("client", "key").distinct())
    m, r = S.run_sync(master, replica, u, 4, cut=materialiser(spark))
    m, r = S.quiesce(m, r)
    locked = {x["key"]: x["val"] for x in S.locked_trace(u, 4).groupBy("key").agg(F.max_by("val", "seq").alias("val")).collect()}
    final = {x["key"]: x["val"] for x in m.collect()}
    assert {k: v for k, v in final.items() if v} == {k: v for k, v in locked.items() if v}
    assert r.where("inflight OR cur <> base").count() == 0 and all(x["cur"] == final[x["key"]] for x in r.collect())
    capped = S.messages(S.push_deltas(S.edit(replica, u), cap=2)).groupBy("client").count().collect()
    assert all(x["count"] <= 2 for x in capped)


@pytest.mark.parametrize("k", [1, 3, 8])
def test_blocks_of_tokens_equal_the_loop_over_tokens(k):
    """Long documents cross blocks; a frequent word, rare ones and an empty document."""
    rng = np.random.default_rng(k)
    sizes = np.array([0, 9000, 1, 700, 0, 300, 2500])
    ends, n = np.cumsum(sizes), int(sizes.sum())
    words = np.minimum(rng.geometric(0.05, n) - 1, 60)
    z, u, alpha = rng.integers(0, k, n), rng.random(n), np.full(k, lda.ALPHA)
    rows, totals = np.zeros((61, k)), np.bincount(z, minlength=k).astype(float)
    np.add.at(rows, (words, z), 1)
    plain, plain_rows, plain_totals = z.copy(), rows.copy(), totals.copy()
    for lo, hi in zip(ends - sizes, ends, strict=True):
        lda._sample_doc(words[lo:hi], plain[lo:hi], plain_rows, plain_totals, u[lo:hi], alpha, lda.BETA, 61 * lda.BETA)
    lda._sample_docs(words, z, ends, rows, totals, u, alpha, lda.BETA, 61 * lda.BETA)
    assert (z == plain).all() and (rows == plain_rows).all() and (totals == plain_totals).all()


def test_draws_at_a_border_between_topics_equal_the_loop():
    """Draws nearer to a border than single precision can tell, on both sides of it and on it."""
    rng = np.random.default_rng(5)
    k, n = 5, 3000
    words, z, alpha = rng.integers(0, 40, n), rng.integers(0, k, n), np.array([0.1, 0.2, 0.05, 0.1, 1.0])
    rows, totals = np.zeros((40, k)), np.bincount(z, minlength=k).astype(float)
    np.add.at(rows, (words, z), 1)
    ends, u, plain, plain_rows, plain_totals = np.array([n]), np.empty(n), z.copy(), rows.copy(), totals.copy()
    for i in range(n):  # the loop, one token at a time, with draws made from its own borders
        own = np.bincount(plain, minlength=k).astype(float)
        for table in (own, plain_rows[words[i]], plain_totals):
            table[plain[i]] -= 1
        p = np.cumsum((own + alpha) * (plain_rows[words[i]] + lda.BETA) / (plain_totals + 40 * lda.BETA))
        u[i] = p[i % (k - 1)] / p[-1] + (i // 4 % 3 - 1) * 1e-12
        plain[i] = min(int(np.searchsorted(p, u[i] * p[-1], "right")), k - 1)
        for table in (plain_rows[words[i]], plain_totals):
            table[plain[i]] += 1
    lda._sample_docs(words, z, ends, rows, totals, u, alpha, lda.BETA, 40 * lda.BETA)
    assert (z == plain).all() and (rows == plain_rows).all() and (totals == plain_totals).all()


def test_draws_of_many_documents_equal_those_of_each():
    docs, sizes = np.array([0, 7, 2**40, 7]), np.array([5, 0, 300, 2])
    one = np.concatenate([lda._site_uniform(7, 3, d, n) for d, n in zip(docs.tolist(), sizes.tolist(), strict=True)])
    assert (lda._site_uniforms(7, 3, docs, sizes) == one).all()


@pytest.mark.parametrize("limit", [lda.VOCAB_BYTES if hasattr(lda, "VOCAB_BYTES") else 0, 1])
def test_local_state_from_texts_equals_the_one_from_tokens(spark, limit):
    """With the vocabulary in the tasks and joined; null, empty and unknown texts, rows that share a doc_id, a negative one."""
    from latentspark.sources import tables as T

    rows = [(1, "One two, two three"), (2, None), (3, ""), (-4, "rare"), (5, "THREE two x " * 40), (6, "two"), (6, "one three two"), (2**40, "Été two 7")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    vocab = T.build_vocab(T.tokenise(docs), 2)
    plain = lda.to_local(lda.init_topics(T.to_ids(T.tokenise(docs), vocab), 5), 3)
    found = lda.local_from_texts(docs, vocab, 5, 3, limit=limit)
    key = lambda df: sorted((r["bucket"], r["doc_id"], tuple(r["words"]), tuple(r["z"])) for r in df.collect())
    assert [r[1:3] for r in key(found)] and [r[:2] for r in key(found)] == [r[:2] for r in key(plain)]
    same = lambda rows: [r for r in rows if r[1] != 6]  # noqa: E731  positions of the shared doc_id repeat, so their order is open
    assert same(key(found)) == same(key(plain))
    assert [sorted(zip(r[2], r[3], strict=True)) for r in key(found) if r[1] == 6] == [sorted(zip(r[2], r[3], strict=True)) for r in key(plain) if r[1] == 6]


def test_a_sweep_emits_only_differences_where_asked(spark):
    z = lda.init_topics(tiny(spark), 3).persist()
    counts = lda.count_word_topic(z)
    args = (lda.to_local(z, 5), lda.word_rows(counts, 3), lda.count_topic(z), 3, 12, 1)
    rows = lambda **x: sorted((r["bucket"], r["word_id"], r["topic"], r["delta"]) for r in lda.sweep_replica(*args, **x).where("kind = 1").collect())
    assert rows() == rows(texts=False) and lda.sweep_replica(*args, texts=False).where("kind = 0").count() == 0


@pytest.mark.parametrize("rounds", [0, 3])
def test_pages_give_the_sweeps_of_rows_of_documents(spark, rounds):
    """Topics, counts and likelihoods over pages of some documents each; only topics and differences are written, and old tables go."""
    from latentspark.operators import metrics, paged
    from latentspark.operators.snapshot import materialiser

    cut, k, v = materialiser(spark), 3, 5000
    rows = [(d, p, (d * 7 + p * p) % v) for d in range(40) for p in range(1 + d * 5 % 90)]
    local = cut(lda.to_local(lda.init_topics(spark.createDataFrame(rows, "doc_id long, pos int, word_id int"), k), 2))
    pages = paged.pages(local, k, cut, 200)
    counts = cut(paged.first_counts(pages, k, v))
    plain, levels = [], []
    trace = lambda epoch, now, c: plain.append(metrics.topic_log_lik(c if rounds else lda.long_counts(now), lda.doc_counts(now), v, k).first()[0])
    end, nwk = lda.fit(local, k, v, 2, rounds, cut, trace)
    topics, final = paged.fit(pages, counts, k, v, 2, rounds, cut, lambda epoch, level: levels.append(level))
    key = lambda df: sorted((r["bucket"], r["doc_id"], tuple(r["words"]), tuple(r["z"])) for r in df.collect())
    assert key(paged.unpack(pages, topics, k)) == key(end) and pages.where("page > 0").count() > 2
    cells = [np.frombuffer(r["data"], np.int64) for r in final.orderBy("page").collect()]
    dense = np.zeros(v * k, np.int64)
    for r in nwk.collect():
        dense[r["word_id"] * k + r["topic"]] = r["n"]
    assert len(cells) == 2 and (np.concatenate(cells) == dense).all()
    assert np.allclose(levels, plain, rtol=1e-12) and len(levels) == 2
    if rounds == 0:
        one = paged.sweep(pages, pages.where("page >= 0").withColumnRenamed("topics", "z"), counts, k, v, 1, [0, 1])
        assert "Exchange" not in one._jdf.queryExecution().executedPlan().toString() and one.rdd.getNumPartitions() == 2


def test_tasks_get_few_large_rows_at_once(spark):
    from latentspark.operators import paged

    sizes = lambda: spark.range(0, 100, 1, 1).mapInArrow(lambda batches: (b.slice(0, 1) for b in batches), "id long").count()
    before = sizes()
    with paged.rows_at_once(spark, 10):
        assert sizes() == 10
    assert sizes() == before == 1


def test_words_are_looked_up_some_at_a_time(spark, monkeypatch):
    from latentspark.sources import tables as T

    docs = spark.createDataFrame([(d, " ".join(chr(97 + (d * i) % 23) * 2 for i in range(30))) for d in range(9)], "doc_id long, text string")
    vocab = T.build_vocab(T.tokenise(docs), 1)
    rows = lambda: sorted((r["doc_id"], tuple(r["words"]), tuple(r["z"])) for r in lda.local_from_texts(docs, vocab, 4, 2).collect())
    whole = rows()
    monkeypatch.setattr(lda, "SLICE", 5)
    assert rows() == whole and len({w for r in whole for w in r[1]}) > 10
