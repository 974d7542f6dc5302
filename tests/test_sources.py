"""Formats, the planted data source in batch and as a stream, and tokenising."""

import pytest
from pyspark.sql import functions as F

from latentspark.functions.udtf import planted_mixture
from latentspark.sources import planted, sinks, tables as T
from latentspark.streaming import streams


@pytest.mark.parametrize("kind", sinks.FORMATS)
def test_formats_round_trip(spark, tmp_path, kind):
    df = spark.createDataFrame([(1, "a,b", 0.5), (2, "é\"x", None), (3, "c", -1.0)], "id long, s string, v double")
    sinks.write(df, str(tmp_path / kind), kind, ["id"] if kind == "parquet" else None)
    got = sinks.read(spark, str(tmp_path / kind), df.schema, kind)
    assert sorted(map(tuple, got.select(*df.columns).collect())) == sorted(map(tuple, df.collect()))
    with pytest.raises(ValueError):
        sinks.read(spark, "x", df.schema, "xml")


def test_planted_source(spark, tmp_path):
    planted.register(spark)
    df = spark.read.format("planted").option("n", 60).option("seed", 3).load()
    assert df.rdd.getNumPartitions() == 4
    rows = {r["id"]: tuple(r) for r in df.collect()}
    assert len(rows) == 60 and {r[3] for r in rows.values()} == {0, 1, 2}
    spark.udtf.register("planted_mixture", planted_mixture)
    assert {r["id"]: tuple(r) for r in spark.sql("SELECT * FROM planted_mixture(60, 3)").collect()} == rows
    s = spark.readStream.format("planted").option("n", 60).option("seed", 3).option("step", 25).load()
    seen = []
    q = s.writeStream.foreachBatch(lambda b, i: seen.extend(r["id"] for r in b.collect())).option("checkpointLocation", str(tmp_path / "cp")).start()
    q.processAllAvailable()
    q.stop()
    assert sorted(set(seen)) == list(range(60))


def test_tokens_and_vocabulary(spark):
    docs = spark.createDataFrame([(1, "One two, TWO three3"), (2, ""), (3, "two one é")], "doc_id long, text string")
    tok = T.tokenise(docs)
    assert [r["word"] for r in tok.where("doc_id = 1").orderBy("pos").collect()] == ["one", "two", "two", "three"]
    vocab = [(r["word"], r["word_id"], r["n"], r["df"]) for r in T.build_vocab(tok, 1).orderBy("word_id").collect()]
    assert vocab == [("two", 0, 3, 2), ("one", 1, 2, 2), ("three", 2, 1, 1), ("é", 3, 1, 1)]
    assert T.build_vocab(tok, 1, max_df=0.4, n_docs=3).count() == 2 and T.build_vocab(tok, 1, size=2).count() == 2
    e = T.to_evidence(T.to_ids(tok, T.build_vocab(tok, 1))).where("doc_id = 1").first()
    assert e["words"] == [1, 0, 0, 2]
    with pytest.raises(ValueError):
        T.to_evidence(tok, "other")


def test_user_day_order_and_late_rows(spark, tmp_path):
    ev = spark.createDataFrame([(2, 1, "2024-01-01 10:00:00", "b"), (1, 1, "2024-01-01 09:00:00", "a"), (3, 1, "2024-01-02 00:00:00", "c")], "event_id long, user_id long, ts string, event_type string").withColumn("ts", F.col("ts").cast("timestamp_ntz"))
    days = {r["day_idx"]: r["actions"] for r in T.user_days(ev).collect()}
    assert days == {0: ["a", "b"], 1: ["c"]}
    src = str(tmp_path / "s")
    for d in ("2024-01-01", "2024-01-10", "2024-01-02"):  # the last file is too late
        spark.createDataFrame([(d + " 12:00:00", "x")], "ts string, event_type string").withColumn("ts", F.col("ts").cast("timestamp")).write.mode("append").parquet(src)
    s = spark.readStream.schema("ts timestamp, event_type string").option("maxFilesPerTrigger", 1).parquet(src)
    out = streams.drain(streams.tumbling(s))
    assert {str(r["start"])[:10] for r in out.collect()} <= {"2024-01-01", "2024-01-02"}
