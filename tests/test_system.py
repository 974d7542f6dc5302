"""Placement, schedules, snapshots, local state, relational operators, streams and plans."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from latentspark import catalog
from latentspark.functions import special
from latentspark.operators import localstate as L, metrics, placement as P, relops as R, schedule as C, snapshot as S, temporal as T
from latentspark.plans import planner
from latentspark.streaming import streams


def test_placement_is_stable_and_bounded(spark):
    k = spark.range(3000).select(F.col("id").alias("key"))
    a, b = P.place(F.col("key"), 8, "xxhash64"), P.place(F.col("key"), 9, "xxhash64")
    moved = k.select(a.alias("a"), b.alias("b")).where("a <> b")
    assert moved.where("b <> 8").count() == 0 and abs(moved.count() / 3000 - 1 / 9) < 0.03
    stats = P.load_stats(k.select("key", a.alias("server")), 8).first()
    assert stats["within"] and stats["largest"] <= P.load_bound(3000, 8) and P.load_bound(3000, 8, tight=True) < P.load_bound(3000, 8)
    assert k.select(P.place(F.col("key"), 1).alias("s")).distinct().collect()[0][0] == 0


@pytest.mark.parametrize("p", [1, 2, 5, 16, 150])
def test_cipher_order_is_a_permutation(spark, p):
    got = {}
    for r in C.orders(spark, 3, p, "cipher").collect():
        got.setdefault(r["client"], {})[r["pos"]] = r["server"]
    for c in range(3):
        order = [got[c][i] for i in range(p)]
        assert sorted(order) == list(range(p)) and order == C.contact_order_numpy(c, p)


def test_efficiency_between_bounds(spark):
    p = 60
    bounds = {r["r"]: r for r in C.efficiency_bounds(spark, 5).collect()}
    assert [round(bounds[r]["lower"], 2) for r in range(1, 6)] == [0.63, 0.73, 0.78, 0.8, 0.82]
    assert [round(bounds[r]["upper"], 2) for r in range(1, 6)] == [0.63, 0.86, 0.95, 0.98, 0.99]
    assert all(abs(b["lower"] - b["lower_sum"]) < 1e-6 for b in bounds.values())
    for r in (1, 3, 5):
        slots = C.contact_slots(C.orders(spark, p, p), r).persist()
        e = C.measure_efficiency(slots, p, r).agg(F.avg("eff_min").alias("lo"), F.avg("eff_any").alias("hi")).first()
        one = np.array([(x["client"], x["server"]) for x in slots.where("slot = 0").collect()])
        flow = C.max_flow_efficiency(one, p, r)
        first = C.measure_efficiency(slots.where("slot = 0"), p, r).first()
        assert first["eff_min"] - 1e-9 <= flow <= first["eff_any"] + 1e-9
        assert bounds[r]["lower"] - 0.05 < e["lo"] <= e["hi"] < bounds[r]["upper"] + 0.05
    assert C.idle_probability(1000, 2)[0] == pytest.approx(C.idle_probability(1000, 2)[1], rel=0.01)
    assert C.fetch_settings(5)["spark.reducer.maxReqsInFlight"] == "5"


def test_snapshot_without_manifest_does_not_exist(spark, tmp_path):
    path = str(tmp_path / "snap")
    a, b = spark.range(10).withColumn("part", F.col("id") % 3), spark.range(20)
    S.write_snapshot(path, 1, {"a": a, "b": b}, {"a": ["part"]})
    b.write.parquet(f"{path}/epoch=2/b")  # a writer that died before its manifest
    epoch, state = S.restore(spark, path)
    assert epoch == 1 and sorted(r["id"] for r in state["a"].collect()) == list(range(10))
    _, part = S.restore(spark, path, parts={"a": "part = 1"})
    assert part["a"].count() == 3 and "PartitionFilters: [isnotnull(part" in part["a"]._jdf.queryExecution().executedPlan().toString()
    assert S.checksum(state["b"]) == S.checksum(b.repartition(5))
    S.write_snapshot(path, 3, {"a": a})
    S.drop_snapshots(spark, path, 1)
    assert S.epochs(spark, path) == [3]
    with pytest.raises(FileNotFoundError):
        S.restore(spark, str(tmp_path / "none"))
    plan = S.checkpoint_plan(1000, 1, 10)
    assert plan["interval"] == pytest.approx(math.sqrt(200))


def test_bucketed_store_joins_without_exchange_and_tiers_agree(spark):
    store = L.LocalStore(spark, "t_local", 4)
    store.write_evidence(spark.range(50).select(F.col("id").alias("doc_id"), F.array(F.lit(1), F.lit(2)).alias("words")))
    store.write_z(spark.range(50).select(F.col("id").alias("doc_id"), F.array(F.lit(0), F.lit(0)).alias("z")), 0)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        assert "Exchange" not in store.read(0)._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    up = lambda df: df.select("doc_id", F.transform("z", lambda x: x + F.col("doc_id").cast("int")).alias("z"))
    out = [sorted((r["doc_id"], tuple(r["z"])) for r in store.scan_update(0, up, tier).collect()) for tier in ("PARQUET", "MEMORY", "MEMORY_AND_DISK", "DISK")]
    assert all(o == out[0] for o in out) and out[0][3] == (3, (3, 3))


def test_joins_equal_plain_joins(spark):
    left = spark.createDataFrame([(i % 3 if i < 80 else i, i) for i in range(120)], "k long, v long")
    right = spark.createDataFrame([(i, -i) for i in range(100)], "k long, w long")
    want = sorted(map(tuple, left.join(right, "k").collect()))
    assert sorted(map(tuple, R.salted_join(left, right, "k", 4).collect())) == want
    assert sorted(map(tuple, R.salted_join(left, right, "k", 4, spark.createDataFrame([(0,), (1,)], "k long")).collect())) == want
    assert all(planner.choose_kernel(k) == n for k, n in ((4, "columns"), (40, "arrays"), (1000, "sparse")))
    assert planner.choose_model_path(10, 4) == "broadcast" and planner.choose_model_path(3_500_000, 1000) == "slice"
    tok, model = left.select(F.col("k").alias("word_id"), "v"), right.select(F.col("k").alias("word_id"), "w")
    for size in (1 << 30, 1):
        assert sorted(map(tuple, planner.join_model(tok, model, 100, 4, size, 10).collect())) == want


def test_special_functions(spark):
    x = spark.createDataFrame([(0.01,), (0.5,), (3.0,), (250.5,)], "x double")
    for r in x.select("x", special.lgamma(F.col("x")).alias("l"), special.digamma(F.col("x")).alias("d")).collect():
        assert r["l"] == pytest.approx(math.lgamma(r["x"]), rel=1e-9)
        assert r["d"] == pytest.approx((math.lgamma(r["x"] * (1 + 1e-6)) - math.lgamma(r["x"] * (1 - 1e-6))) / (2e-6 * r["x"]), rel=1e-3)
    special.register(spark)
    assert 0 <= spark.sql("SELECT uniform52('1:2:3') u").first()["u"] < 1 and spark.sql("SELECT place_min(7, 4) s").first()["s"] in range(4)


def test_decay_limits_and_barrier(spark):
    c = spark.createDataFrame([(1, d, d + 1) for d in (0, 1, 3)], "u long, day_idx int, n long")
    past = lambda decay: [r["past"] for r in T.decayed_past(c, ["u"], decay).orderBy("day_idx").collect()]
    assert past(0) == [0, 0, 0] and past(1) == [0, 1, 3] and past(0.5) == pytest.approx([0, 0.5, 0.125 + 2 * 0.25])
    window = [r["past"] for r in T.decayed_past(c, ["u"], 0.5, window=2).orderBy("day_idx").collect()]
    assert window == pytest.approx([0, 0.5, 2 * 0.25])
    leave = T.barrier_phases(21, 4, [0.0] * 20 + [7.0])
    assert min(leave) >= 7 and max(leave) == 7 + 2 * 2
    assert T.barrier_tree(spark, 21, 4).agg(F.max("level")).first()[0] == 2
    assert T.barrier_reduce(spark.range(10).toDF("x"), "x", 2) == 45


def test_roc_area_with_ties(spark):
    rows = [(0.1, 0), (0.4, 1), (0.4, 0), (0.8, 1)]
    auc = metrics.roc_area(spark.createDataFrame(rows, "score double, label int")).first()["auc"]
    assert auc == pytest.approx(np.mean([1.0 if a > b else 0.5 if a == b else 0.0 for a, x in rows if x for b, y in rows if not y]))


def test_stream_restarts_from_its_checkpoint(spark, tmp_path):
    src, cp = str(tmp_path / "src"), str(tmp_path / "cp")
    seen = []
    write = lambda lo, hi: spark.range(lo, hi).write.mode("append").parquet(src)
    stream = lambda: spark.readStream.schema("id long").parquet(src)
    write(0, 5)
    streams.stages(stream(), lambda b, i: seen.append((i, b.count())), cp)
    write(5, 12)
    streams.stages(stream(), lambda b, i: seen.append((i, b.count())), cp)
    assert seen == [(0, 5), (1, 7)]


def test_plans(spark):
    sf = "/root/testdata/sf0.001"
    q = catalog.queries()
    plan = lambda n: q[n](spark, sf)._jdf.queryExecution().executedPlan().toString()
    scan = plan("scan_prune")
    assert "PushedFilters: [IsNotNull(ts)" in scan and "ReadSchema: struct<ts:timestamp_ntz,user_id:bigint,event_type:string>" in scan
    for n in ("lda_nwk", "sync_apply_merged", "tok_counts", "interval_join", "place_ring", "lda_sweep_1"):
        assert "CartesianProduct" not in plan(n)
    assert "partial_sum" in plan("sync_apply_merged") and "partial_count" in plan("lda_nk")
    assert set(catalog.oracle_sql()) <= set(q)


def test_state_grows_without_moving_what_is_known(spark, tmp_path):
    from latentspark.operators import lda, sync
    from latentspark.sources import tables as tab

    tok = spark.createDataFrame([(1, 0, "a"), (1, 1, "b"), (1, 2, "a")], "doc_id long, pos int, word string")
    vocab = tab.build_vocab(tok, 1)
    more = tok.unionByName(spark.createDataFrame([(2, 0, "z"), (2, 1, "c"), (2, 2, "z"), (2, 3, "a")], tok.schema))
    ids = {r["word"]: r["word_id"] for r in tab.extend_vocab(vocab, more).collect()}
    assert ids == {"a": 0, "b": 1, "z": 2, "c": 3}
    master = spark.createDataFrame([(1, 5.0)], "key long, val double")
    grown = sync.extend_master(master, spark.createDataFrame([(1,), (2,), (2,)], "key long"))
    assert sorted(map(tuple, grown.collect())) == [(1, 5.0), (2, 0.0)]
    replica = sync.open_replicas(grown, spark.createDataFrame([(0, 1), (1, 2)], "client int, key long"))
    edited = sync.edit(replica, spark.createDataFrame([(0, 1, 2.0)], "client int, key long, amount double"))
    S.snapshot_via_sync(str(tmp_path / "s"), 1, grown, edited)
    assert sorted(map(tuple, S.restore(spark, str(tmp_path / "s"))[1]["master"].collect())) == [(1, 7.0), (2, 0.0)]
    z = lda.init_topics(tab.to_ids(more, tab.build_vocab(more, 1)), 2)
    even, skewed = (lda.sweep_frozen(z, 2, 4, 1, alpha=a).agg(F.sum("z")).first()[0] for a in (0.1, [1e-9, 1e4]))
    assert even < skewed == 7
