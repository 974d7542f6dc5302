"""Draining, unsynchronised replicas, long histories, drawn interests, late and repeated stream rows."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from latentspark.operators import lda, mixture as M, schedule, sync as S, temporal as T
from latentspark.operators.snapshot import materialiser, shared_dir
from latentspark.streaming import streams as X


def test_draining_keeps_what_is_under_way(spark):
    master = spark.createDataFrame([(k, 0.0) for k in range(6)], "key long, val double")
    needed = spark.createDataFrame([(c, k) for c in range(4) for k in range(6) if (c + k) % 2], "client int, key long")
    edits = needed.select("client", "key", (F.col("client") * 10.0 + F.col("key") + 1).alias("amount"))
    pushed = S.push_deltas(S.edit(S.open_replicas(master, needed), edits))
    sent = S.messages(pushed)
    arrived, under_way = sent.where("client < 2"), sent.where("client >= 2")
    new = S.apply_merged(master, arrived)
    back = S.absorb_master(S.edit(S.commit(pushed), edits), S.replies(new, arrived, pushed))
    before = {r["key"]: r["total"] for r in S.conservation(new, back, under_way).collect()}
    settled, replica = S.quiesce(new, back, in_flight=under_way)
    truth = {r["key"]: r["v"] for r in edits.groupBy("key").agg((2 * F.sum("amount")).alias("v")).collect()}
    assert {r["key"]: r["val"] for r in settled.collect()} == before == truth
    assert all(r["cur"] == r["base"] == truth[r["key"]] and not r["inflight"] for r in replica.collect())


def test_replicas_that_never_synchronise_keep_valid_counts(spark):
    rng = np.random.default_rng(5)
    rows = [(d, p, int(rng.integers(0, 6))) for d in range(30) for p in range(15)]
    z = lda.init_topics(spark.createDataFrame(rows, "doc_id long, pos int, word_id int"), 3)
    local, counts = lda.fit(lda.to_local(z, 3), 3, 6, 4, 0, materialiser(spark))  # raises on a count below 0
    assert counts.agg(F.sum("n")).first()[0] == 450 == local.select(F.sum(F.size("z"))).first()[0]


def test_a_bucket_goes_on_with_its_own_differences(spark):
    """One bucket that never synchronises is the sampler without staleness."""
    rng = np.random.default_rng(6)
    rows = [(d, p, int(rng.integers(0, 6))) for d in range(12) for p in range(10)]
    local = materialiser(spark)(lda.to_local(lda.init_topics(spark.createDataFrame(rows, "doc_id long, pos int, word_id int"), 3), 1))
    never, always = (lda.fit(local, 3, 6, 3, r, materialiser(spark))[0].orderBy("doc_id").collect() for r in (0, 1))
    assert [r["z"] for r in never] == [r["z"] for r in always]


@pytest.mark.parametrize("decay", [0.5, 0.8, 0.001])
def test_decay_over_long_histories(spark, decay):
    days = [0, 1, 3, 4, 1023, 1024, 1101, 3180, 3181, 5000, 5001, 5200]
    rows = [("u", d, 1 + d % 3) for d in days] + [("v", 4999, 2), ("v", 5000, 1)]
    out = T.decayed_past(spark.createDataFrame(rows, "u string, day_idx int, n int"), ["u"], decay).collect()
    assert len(out) == len(rows)
    for r in out:
        want = sum(n * decay ** (r["day_idx"] - s) for u, s, n in rows if u == r["u"] and s < r["day_idx"])
        assert math.isclose(r["past"], want, rel_tol=1e-9, abs_tol=1e-200)


def test_drawn_interest_moves_the_prior(spark):
    rows = [(u, 0, p, p % 2, (u + p) % 2) for u in range(200) for p in range(4)]
    day = spark.createDataFrame(rows, "user_id long, day_idx int, pos int, word int, z int")
    none = lambda kind: spark.createDataFrame([], kind + "topic int, past double")
    share = lambda omega: T.day_sweep(day, none("user_id long, "), none(""), none("word int, "), 2, 2, 1, share=50.0, omega=omega).agg(F.avg("z")).first()[0]
    assert share([0.9, 0.1]) < 0.3 < 0.7 < share([0.1, 0.9])


def test_modes_do_not_draw(spark):
    z = M.init_memberships(spark.createDataFrame([(i, float(i % 7)) for i in range(70)], "id long, x double"), 2)
    params = {r["j"]: r["m_x"] for r in M.draw_components(M.component_stats(z, ["x"]), ["x"], 2, mode="map").collect()}
    for r in M.component_stats(z, ["x"]).collect():
        assert math.isclose(params[r["j"]], r["s_x"] / (r["n"] + 0.01))


def test_moments_of_vectors(spark):
    x = np.random.default_rng(1).normal(size=(50, 5))
    df = spark.createDataFrame([(r.tolist(),) for r in x] + [(None,)], "v array<double>").repartition(3)
    got = {(r["i"], r["j"]): r["v"] for r in M.moments_of_vectors(df, "v").collect()}
    assert got[-1, -1] == 50 and all(math.isclose(got[i, -1], x[:, i].sum(), abs_tol=1e-9) for i in range(5))
    assert all(math.isclose(got[i, j], x[:, i] @ x[:, j], abs_tol=1e-9) for i in range(5) for j in range(i + 1)) and len(got) == 21


def test_cipher_order_just_above_a_power_of_four(spark):
    p = 257
    got = [r["server"] for r in schedule.orders(spark, 1, p, "cipher").orderBy("pos").collect()]
    assert sorted(got) == list(range(p)) and got == schedule.contact_order_numpy(0, p)


def test_copies_in_later_batches_are_dropped(spark):
    e = spark.createDataFrame([(i, 10**9 + i * 3600) for i in range(40)], "event_id long, s long").select("event_id", F.timestamp_seconds("s").alias("ts"))
    where = f"{shared_dir(spark)}/test-dedup"
    out = X.arriving(spark, [e, e, e], lambda s: X.drain(X.deduplicated(s, "10 days"), checkpoint=where))
    assert sorted(r["event_id"] for r in out.collect()) == list(range(40))


def test_complete_mode_leaves_no_table_on_the_driver(spark):
    d = spark.createDataFrame([(i % 3, float(i)) for i in range(30)], "key long, delta double")
    where = f"{shared_dir(spark)}/test-complete"
    out = X.arriving(spark, [d, d], lambda s: X.drain(X.stream_master(s), "complete", where))
    assert {r["key"]: r["val"] for r in out.collect()} == {k: 2.0 * sum(range(k, 30, 3)) for k in range(3)}
    assert not [t for t in spark.catalog.listTables() if t.name.startswith("s") and len(t.name) == 33]


def test_convergence_covers_all_words_and_enough_sweeps(spark):
    """By default no word is dropped, every trace has ten sweeps, and old tables go."""
    import inspect

    from latentspark.plans import experiments

    have = {n: p.default for n, p in inspect.signature(experiments.convergence).parameters.items()}
    assert have["min_count"] == 1 and have["epochs"] >= 10 and have["k"] >= 8 and have["rounds"] == (0, 1, 4)


def test_superseded_state_goes_from_the_shared_folder(spark, tmp_path):
    rows = [(d, p, (d + p) % 6) for d in range(12) for p in range(10)]
    start = lda.to_local(lda.init_topics(spark.createDataFrame(rows, "doc_id long, pos int, word_id int"), 3), 2)
    left = {}
    for epochs in (2, 6):
        cut = materialiser(spark, str(tmp_path / str(epochs)))
        local, counts = lda.fit(start, 3, 6, epochs, 2, cut)
        assert local.count() == 12 and counts.agg(F.sum("n")).first()[0] == 120
        left[epochs] = len(list((tmp_path / str(epochs)).iterdir()))
    assert left[2] == left[6]
