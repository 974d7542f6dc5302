"""Streaming queries: run over the given files to the end and return the output as a table."""

from __future__ import annotations

from pyspark.sql import functions as F

from latentspark.registry import query
from latentspark.sources.tables import load
from latentspark.streaming import streams as S


@query("SELECT (ts::DATE)::VARCHAR AS day, event_type, count(*)::BIGINT AS n FROM events GROUP BY ALL")
def stream_tumbling(spark, sf):
    out = S.drain(S.tumbling(S.stream_table(spark, sf, "events")), "complete")
    return out.select(F.to_date("start").cast("string").alias("day"), "event_type", "n")


@query("SELECT (d::DATE)::VARCHAR AS day, count(*)::BIGINT AS n, round(sum(value), 4) AS total FROM events, LATERAL (SELECT unnest([epoch(ts)::BIGINT // 86400, epoch(ts)::BIGINT // 86400 - 1]) AS k) x, LATERAL (SELECT DATE '1970-01-01' + k::INTEGER AS d) y GROUP BY ALL".replace("epoch(ts)::BIGINT", "floor(epoch(ts))::BIGINT"))
def stream_sliding(spark, sf):
    """Two-day windows every day."""
    out = S.drain(S.sliding(S.stream_table(spark, sf, "events")), "complete")
    return out.select(F.to_date("start").cast("string").alias("day"), "n", F.round("total", 4).alias("total"))


@query("""WITH g AS (SELECT user_id, ts, CASE WHEN lag(ts) OVER w IS NULL OR ts - lag(ts) OVER w >= INTERVAL 6 HOUR THEN 1 ELSE 0 END AS b FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
s AS (SELECT user_id, ts, sum(b) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM g) SELECT user_id, epoch_us(min(ts)) AS start_us, count(*)::BIGINT AS n FROM s GROUP BY user_id, k""")
def stream_session(spark, sf):
    out = S.drain(S.sessions(S.stream_table(spark, sf, "events")), "complete")
    return out.select("user_id", F.unix_micros("start").alias("start_us"), "n")


@query("SELECT l_partkey AS key, round(sum(l_quantity), 4) AS val, count(*)::BIGINT AS messages FROM lineitem GROUP BY 1")
def stream_master_final(spark, sf):
    """The owner's values after a stream of differences."""
    d = S.stream_table(spark, sf, "lineitem").select(F.col("l_partkey").alias("key"), F.col("l_quantity").alias("delta"))
    return S.drain(S.stream_master(d), "complete").select("key", F.round("val", 4).alias("val"), "messages")


@query("SELECT user_id, (ts::DATE)::VARCHAR AS day, count(*)::BIGINT AS n FROM events GROUP BY ALL")
def stream_userday_counts(spark, sf):
    e = S.stream_table(spark, sf, "events").withWatermark("ts", "1 day").groupBy("user_id", F.window("ts", "1 day")).agg(F.count(F.lit(1)).alias("n"))
    return S.drain(e, "complete").select("user_id", F.to_date("window.start").cast("string").alias("day"), "n")


@query("SELECT event_id, user_id, e.event_type, n::BIGINT AS weight FROM events e JOIN (SELECT event_type, count(*) AS n FROM events GROUP BY 1) m ON m.event_type = e.event_type")
def stream_static_join(spark, sf):
    """Each streamed action with its prior from a frozen table."""
    model = load(spark, sf, "events").groupBy("event_type").agg(F.count(F.lit(1)).alias("weight"))
    return S.drain(S.annotate(S.stream_table(spark, sf, "events").select("event_id", "user_id", "event_type"), model, "event_type")).select("event_id", "user_id", "event_type", "weight")


@query("SELECT a.user_id, epoch_us(a.ts) AS click_us, epoch_us(b.ts) AS buy_us FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def stream_stream_join(spark, sf):
    out = S.drain(S.click_to_purchase(S.stream_table(spark, sf, "events")))
    return out.select("user_id", F.unix_micros("click_ts").alias("click_us"), F.unix_micros("buy_ts").alias("buy_us"))


def _where(spark) -> str:
    import uuid

    from latentspark.operators.snapshot import shared_dir

    return f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"


def _timed(spark, sf):
    e = load(spark, sf, "events")
    return e.withColumn("ts", F.col("ts").cast("timestamp"))


@query("SELECT event_id, user_id FROM events")
def stream_dedup(spark, sf):
    """Every event arrives twice, the copies in a later batch; each is kept once."""
    e, where = _timed(spark, sf).select("event_id", "user_id", "ts"), _where(spark)
    out = S.arriving(spark, [e, e], lambda s: S.drain(S.deduplicated(s, "60 days"), checkpoint=where))
    return out.select("event_id", "user_id")


@query("""WITH m AS (SELECT max(ts) - INTERVAL 1 DAY AS mark, min(ts)::DATE AS first FROM events)
SELECT (ts::DATE)::VARCHAR AS day, event_type, count(*)::BIGINT AS n FROM events, m WHERE ts::DATE >= first + 2 AND ts::DATE + INTERVAL 1 DAY <= mark GROUP BY ALL""")
def stream_late(spark, sf):
    """Day counts that are final: the first two days arrive after all others, past the watermark, and are dropped; the last day stays open."""
    e, where = _timed(spark, sf).select("ts", "event_type"), _where(spark)
    first = F.lit(e.agg(F.min(F.to_date("ts"))).first()[0])
    late = F.to_date("ts") < F.date_add(first, 2)
    out = S.arriving(spark, [e.where(~late), e.where(late)], lambda s: S.drain(S.tumbling(s), checkpoint=where))
    return out.select(F.to_date("start").cast("string").alias("day"), "event_type", "n")


@query("SELECT l_partkey AS key, count(*)::BIGINT AS replies, sum(l_quantity) AS val FROM lineitem GROUP BY 1")
def stream_replies(spark, sf):
    """Number of replies and final value for each key of the stateful owner."""
    d = S.stream_table(spark, sf, "lineitem").select((F.col("l_orderkey") % 8).cast("int").alias("client"), F.col("l_partkey").alias("key"), F.col("l_quantity").alias("delta"))
    return S.drain(S.replies(d)).groupBy("key").agg(F.count(F.lit(1)).alias("replies"), F.max("new").alias("val"))


@query()
def stream_docs_topics(spark, sf):
    """Documents arrive in three parts: each batch is folded in against the counts of those before it, then its counts join them.

    What a batch leaves is written by its number, so a batch that runs again finds what it found before.
    """
    from latentspark.operators import lda
    from latentspark.operators.snapshot import materialiser
    from latentspark.sources import tables as T

    k, cut, where = 4, materialiser(spark), _where(spark)
    docs = load(spark, sf, "documents").select("doc_id", "text")
    vocab = cut(T.build_vocab(T.tokenise(docs), 20))
    v = vocab.count()
    done = []

    def stage(batch, i: int) -> None:
        z = cut(lda.init_topics(T.to_ids(T.tokenise(batch), vocab), k))
        tally = lambda rows: rows.groupBy("word_id", "z").agg(F.sum("n").alias("n"))
        before = spark.read.parquet(f"{where}/counts/{done[-1]}") if done else None
        for s in range(2):
            own = z.withColumn("n", F.lit(1).cast("long")).select("word_id", "z", "n")
            z = cut(lda.sweep_frozen(z, k, v, 10 * i + s + 1, counts_from=tally(own if before is None else own.unionByName(before))))
        own = z.withColumn("n", F.lit(1).cast("long")).select("word_id", "z", "n")
        tally(own if before is None else own.unionByName(before)).write.mode("overwrite").parquet(f"{where}/counts/{i}")
        lda.count_doc_topic(z).withColumn("batch", F.lit(i)).write.mode("overwrite").parquet(f"{where}/topics/{i}")
        done.append(i)

    part = F.pmod(F.xxhash64("doc_id"), F.lit(3))
    S.arriving(spark, [docs.where(part == i) for i in range(3)], lambda s: S.stages(s, stage, f"{where}/cp"))
    return spark.read.parquet(*[f"{where}/topics/{i}" for i in done])
