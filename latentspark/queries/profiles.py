"""Temporal profile queries on events, and the feature comparison on labelled documents."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from latentspark.operators import chain as C, features as X, lda, metrics, temporal as P
from latentspark.queries import topics as TQ
from latentspark.registry import query
from latentspark.sources import tables as T
from latentspark.sources.tables import load

K, DECAY = 3, 0.8
U = "('0x' || substr(md5('13:{e}:' || user_id || ':' || day_idx || ':' || pos), 1, 13))::BIGINT / 4503599627370496.0::DOUBLE"
DAYS = f"""ud AS (SELECT user_id, (ts::DATE - DATE '2024-01-01')::INTEGER AS day_idx, row_number() OVER (PARTITION BY user_id, ts::DATE ORDER BY ts, event_id) - 1 AS pos, list_position(['click', 'error', 'purchase', 'signup', 'view'], event_type) - 1 AS word FROM events),
z0 AS (SELECT *, floor({U.format(e=0)} * 3)::INTEGER AS z FROM ud)"""


def events(spark, sf) -> DataFrame:
    return load(spark, sf, "events").select("user_id", "ts", "event_id", "event_type")


def start(spark, sf) -> DataFrame:
    return P.init_user_days(events(spark, sf), C.SYMBOLS, K)


def days_of(spark, sf) -> list[int]:
    """Day numbers in the log, in order: one for each calendar day."""
    return sorted(r["d"] for r in load(spark, sf, "events").select(T.day_index(F.col("ts")).alias("d")).distinct().collect())


@query("SELECT user_id, (ts::DATE)::VARCHAR AS day, (ts::DATE - DATE '2024-01-01')::INTEGER AS day_idx, string_agg(event_type, ' ' ORDER BY ts, event_id) AS actions FROM events GROUP BY user_id, ts::DATE")
def user_day_bags(spark, sf):
    d = T.user_days(events(spark, sf))
    return d.select("user_id", F.col("day").cast("string").alias("day"), "day_idx", F.array_join("actions", " ").alias("actions"))


def past_sql(keys: str) -> str:
    on = " AND ".join(f"b.{k} = a.{k}" for k in keys.split(", "))
    return f"c AS (SELECT {keys}, z AS topic, day_idx, count(*) AS n FROM z0 GROUP BY ALL) SELECT {', '.join('a.' + k for k in keys.split(', '))}, a.topic, a.day_idx, round(coalesce((SELECT sum(b.n * pow(8e-1, a.day_idx - b.day_idx)) FROM c b WHERE {on} AND b.topic = a.topic AND b.day_idx < a.day_idx), 0), 6) AS past FROM c a"


def past(z: DataFrame, *keys: str) -> DataFrame:
    counts = z.groupBy(*keys, F.col("z").alias("topic"), "day_idx").agg(F.count(F.lit(1)).alias("n"))
    out = P.decayed_past(counts, [*keys, "topic"], DECAY)
    return out.select(*keys, "topic", "day_idx", F.round("past", 6).alias("past"))


@query(f"WITH {DAYS}, {past_sql('user_id')}")
def tlda_user_prior(spark, sf):
    return past(start(spark, sf), "user_id")


@query(f"WITH {DAYS}, c AS (SELECT z AS topic, day_idx, count(*) AS n FROM z0 GROUP BY ALL) SELECT a.topic, a.day_idx, round(coalesce((SELECT sum(b.n * pow(8e-1, a.day_idx - b.day_idx)) FROM c b WHERE b.topic = a.topic AND b.day_idx < a.day_idx), 0), 6) AS past FROM c a")
def tlda_topic_prior(spark, sf):
    return past(start(spark, sf))


@query(f"WITH {DAYS}, {past_sql('word')}".replace("a.word, a.topic", "a.word::INTEGER AS word, a.topic"))
def tlda_action_prior(spark, sf):
    return past(start(spark, sf), "word")


DAY1 = f"""WITH {DAYS}, h AS (SELECT * FROM z0 WHERE day_idx = 0), t AS (SELECT * FROM z0 WHERE day_idx = 1), tp AS (SELECT k FROM range(0, 3) r(k)),
up AS (SELECT user_id, z AS k, count(*) * 8e-1 AS n FROM h GROUP BY ALL), ap AS (SELECT word, z AS k, count(*) * 8e-1 AS n FROM h GROUP BY ALL), gp AS (SELECT k, count(z) * 8e-1 AS n FROM tp LEFT JOIN h ON z = k GROUP BY k),
d AS (SELECT user_id, z AS k, count(*) AS n FROM t GROUP BY ALL), w AS (SELECT word, z AS k, count(*) AS n FROM t GROUP BY ALL), s AS (SELECT k, count(z) AS n FROM tp LEFT JOIN t ON z = k GROUP BY k), g AS (SELECT sum(n) AS n FROM gp),
q AS (SELECT t.user_id, t.day_idx, t.pos, t.word, tp.k, floor((coalesce(d.n, 0) - (t.z = tp.k)::INTEGER + (1e-1 + 1e0 * ((gp.n + 1e-1) / (g.n + 3 * 1e-1)) + coalesce(up.n, 0))) * (coalesce(w.n, 0) - (t.z = tp.k)::INTEGER + (1e-2 + 1e0 * coalesce(ap.n, 0))) / (s.n - (t.z = tp.k)::INTEGER + (5 * 1e-2 + 1e0 * gp.n)) * 1099511627776e0)::BIGINT AS q
 FROM t CROSS JOIN tp JOIN s USING (k) JOIN gp USING (k) CROSS JOIN g LEFT JOIN up ON up.user_id = t.user_id AND up.k = tp.k LEFT JOIN ap ON ap.word = t.word AND ap.k = tp.k LEFT JOIN d ON d.user_id = t.user_id AND d.k = tp.k LEFT JOIN w ON w.word = t.word AND w.k = tp.k),
c AS (SELECT *, sum(q) OVER (PARTITION BY user_id, pos ORDER BY k) AS c, sum(q) OVER (PARTITION BY user_id, pos) AS total FROM q)
SELECT user_id, pos::INTEGER AS pos, word::INTEGER AS word, min(k)::INTEGER AS z FROM c WHERE c::DOUBLE > {U.format(e=1)} * total OR k = 2 GROUP BY ALL"""


@query(DAY1)
def tlda_day1_sweep(spark, sf):
    """The second day given decayed counts of the first."""
    z = start(spark, sf).persist()
    n = lambda *keys: z.where("day_idx = 0").groupBy(*keys, F.col("z").alias("topic")).agg((F.count(F.lit(1)) * F.lit(DECAY)).alias("past"))
    return P.day_sweep(z.where("day_idx = 1"), n("user_id"), n(), n("word"), K, 5, 1).select("user_id", "pos", "word", "z")


@query(DAY1.replace("((gp.n + 1e-1) / (g.n + 3 * 1e-1))", "[5e-1, 3e-1, 2e-1][tp.k + 1]"))
def tlda_omega_sweep(spark, sf):
    """The second day given decayed counts of the first and a drawn global interest."""
    z = start(spark, sf).persist()
    n = lambda *keys: z.where("day_idx = 0").groupBy(*keys, F.col("z").alias("topic")).agg((F.count(F.lit(1)) * F.lit(DECAY)).alias("past"))
    return P.day_sweep(z.where("day_idx = 1"), n("user_id"), n(), n("word"), K, 5, 1, omega=[0.5, 0.3, 0.2]).select("user_id", "pos", "word", "z")


@query(f"WITH {DAYS} SELECT day_idx, z AS topic, count(*)::BIGINT AS n FROM z0 GROUP BY ALL")
def omega_counts(spark, sf):
    return start(spark, sf).groupBy("day_idx", F.col("z").alias("topic")).agg(F.count(F.lit(1)).alias("n"))


@query()
def omega_draw(spark, sf):
    n = start(spark, sf).where("day_idx = 0").groupBy(F.col("z").alias("topic")).agg(F.count(F.lit(1)).alias("n"))
    return spark.createDataFrame([(i, x) for i, x in enumerate(P.resample_omega(n, K))], "topic int, p double")


@query("""WITH RECURSIVE t AS (SELECT 0 AS node, NULL::INTEGER AS parent, 0 AS level UNION ALL SELECT (t.node * 4 + c)::INTEGER, t.node, t.level + 1 FROM t, range(1, 5) r(c) WHERE t.node * 4 + c < 1000) SELECT node, parent, level FROM t""")
def barrier_depth(spark, sf):
    return P.barrier_tree(spark, 1000, 4)


@query("SELECT (('0x' || substr(md5(user_id::VARCHAR), 1, 8))::BIGINT % 16)::INTEGER AS client, count(DISTINCT user_id)::BIGINT AS users, count(DISTINCT (user_id, ts::DATE))::BIGINT AS user_days FROM events GROUP BY 1")
def user_balance(spark, sf):
    d = P.assign_users(events(spark, sf).select("user_id", F.to_date("ts").alias("day")).distinct(), 16)
    return d.groupBy("client").agg(F.count_distinct("user_id").alias("users"), F.count(F.lit(1)).alias("user_days"))


@query()
def tlda_static(spark, sf):
    """The static model on user-days: one frozen sweep over all days together."""
    z = start(spark, sf).select((F.col("user_id") * 1000 + F.col("day_idx")).alias("doc_id"), "pos", F.col("word").alias("word_id"), "z").persist()
    return lda.theta(lda.count_doc_topic(lda.sweep_frozen(z, K, 5, 1, 13)), K)


@query()
def tlda_run_ll(spark, sf):
    """Log-likelihood of every day's block under day-by-day inference."""
    from latentspark.operators.snapshot import materialiser

    out = None
    for d, z, omega in P.run(events(spark, sf), C.SYMBOLS, K, days_of(spark, sf), 1, DECAY, cut=materialiser(spark)):
        t = z.select(F.col("user_id").alias("doc_id"), F.col("word").alias("word_id"), "z")
        row = metrics.topic_log_lik(lda.count_word_topic(t), lda.count_doc_topic(t), 5, K).select(F.lit(d).alias("day_idx"), "log_lik", F.lit(omega[0]).alias("omega0"))
        out = row if out is None else out.unionByName(row)
    return out


@query()
def w_daily_profile(spark, sf):
    """Interest of every user on the last day of daily stages."""
    from latentspark.operators.snapshot import materialiser

    last = None
    for d, z, _ in P.run(events(spark, sf), C.SYMBOLS, K, days_of(spark, sf), 1, DECAY, cut=materialiser(spark)):
        last = z
    n = last.groupBy(F.col("user_id").alias("doc_id"), F.col("z").alias("topic")).agg(F.count(F.lit(1)).alias("n"))
    return lda.theta(n, K).withColumnRenamed("doc_id", "user_id")


NEXT = """WITH d AS (SELECT DISTINCT user_id, ts::DATE AS day FROM events), p AS (SELECT DISTINCT user_id, ts::DATE AS day FROM events WHERE event_type = 'purchase'), f AS (SELECT user_id, ts::DATE AS day, count(*) FILTER (event_type = 'purchase') AS score FROM events GROUP BY ALL)"""


@query(f"""{NEXT}, s AS (SELECT f.score, (p.user_id IS NOT NULL)::INTEGER AS label FROM f LEFT JOIN p ON p.user_id = f.user_id AND p.day = f.day + 1),
r AS (SELECT label, rank() OVER (ORDER BY score) + (count(*) OVER (PARTITION BY score) - 1) / 2 AS r FROM s)
SELECT sum(label)::BIGINT AS positives, sum(1 - label)::BIGINT AS negatives, round((sum(r) FILTER (label = 1) - sum(label) * (sum(label) + 1) / 2) / (sum(label) * sum(1 - label)::DOUBLE), 6) AS auc FROM r""")
def roc_next_day(spark, sf):
    """Does the number of today's purchases rank tomorrow's purchase?"""
    e = events(spark, sf).withColumn("day", F.to_date("ts"))
    f = e.groupBy("user_id", "day").agg(F.sum(F.when(F.col("event_type") == "purchase", 1).otherwise(0)).alias("score"))
    p = e.where("event_type = 'purchase'").select("user_id", F.date_sub("day", 1).alias("day"), F.lit(1).alias("hit")).distinct()
    return metrics.roc_area(f.join(p, ["user_id", "day"], "left").select("score", F.coalesce("hit", F.lit(0)).alias("label")))


def doc_scores(expression: str) -> str:
    return f"""WITH s AS (SELECT {expression} AS score, quality AS label FROM documents JOIN labels USING (doc_id)), r AS (SELECT label, rank() OVER (ORDER BY score) + (count(*) OVER (PARTITION BY score) - 1) / 2 AS r FROM s)
SELECT sum(label)::BIGINT AS positives, sum(1 - label)::BIGINT AS negatives, round((sum(r) FILTER (label = 1) - sum(label) * (sum(label) + 1) / 2) / (sum(label) * sum(1 - label)::DOUBLE), 6) AS auc FROM r"""


def labelled(spark, sf) -> DataFrame:
    return load(spark, sf, "documents").select("doc_id", "text", "lang").join(load(spark, sf, "labels"), "doc_id")


@query(doc_scores("length(text)"))
def roc_area_length(spark, sf):
    return metrics.roc_area(labelled(spark, sf).select(F.length("text").alias("score"), F.col("quality").alias("label")))


@query(doc_scores("-length(regexp_replace(text, '[^#$%&*|]', '', 'g'))"))
def roc_area_symbols(spark, sf):
    return metrics.roc_area(labelled(spark, sf).select((-F.length(F.regexp_replace("text", "[^#$%&*|]", ""))).alias("score"), F.col("quality").alias("label")))


@query(r"""SELECT doc_id, (('0x' || substr(md5(word), 1, 4))::INTEGER % 256)::INTEGER AS bucket, count(*)::BIGINT AS n FROM (SELECT doc_id, unnest(regexp_extract_all(lower(text), '\p{L}+')) AS word FROM documents) GROUP BY ALL""")
def feat_bow(spark, sf):
    t = T.tokenise(load(spark, sf, "documents").select("doc_id", "text"))
    bucket = (F.conv(F.substring(F.md5("word"), 1, 4), 16, 10).cast("int") % 256).alias("bucket")
    return t.groupBy("doc_id", bucket).agg(F.count(F.lit(1)).alias("n"))


@query("WITH " + TQ.Z0 + TQ.sweep_sql("t0", "t1", 1) + " SELECT doc_id, " + ", ".join(f"round(((count(*) FILTER (z = {t})) + 1e-1) / (count(*) + 4 * 1e-1), 6) AS p{t}" for t in range(4)) + " FROM t1 GROUP BY doc_id")
def feat_topics(spark, sf):
    """Topic shares of every document as a feature vector, spelled out."""
    from pyspark.ml.functions import vector_to_array

    z, vocab = TQ.start(spark, sf)
    v = X.topic_shares(lda.theta(lda.count_doc_topic(lda.sweep_frozen(z, TQ.K, TQ.v_size(vocab), 1, TQ.SEED)), TQ.K), TQ.K)
    a = vector_to_array("topics")
    return v.select("doc_id", *[F.round(F.get(a, F.lit(t)), 6).alias(f"p{t}") for t in range(TQ.K)])


@query("""WITH k AS (SELECT count(DISTINCT l_partkey) AS k, count(*) AS n FROM lineitem), g AS (SELECT unnest([100, 300, 1000]) AS machines)
SELECT machines::INTEGER AS machines, round(n * 4 / (machines * 1e6), 9) AS rebuild_s, round(k * 2 / (machines * 1e3), 9) AS sync_s, round(k * 16 / (machines * 1e8), 9) AS load_s FROM k, g""")
def recovery_model(spark, sf):
    """Modelled recovery: rebuild from all local state, one full synchronisation of all keys, or a load of the snapshot."""
    li = load(spark, sf, "lineitem").agg(F.count_distinct("l_partkey").alias("k"), F.count(F.lit(1)).alias("n"))
    g = li.withColumn("machines", F.explode(F.array(F.lit(100), F.lit(300), F.lit(1000))))
    m = F.col("machines")
    return g.select("machines", F.round(F.col("n") * 4 / (m * F.lit(1e6)), 9).alias("rebuild_s"), F.round(F.col("k") * 2 / (m * F.lit(1e3)), 9).alias("sync_s"), F.round(F.col("k") * 16 / (m * F.lit(1e8)), 9).alias("load_s"))


def _roc(spark, sf, kind: str, sweeps: int = 3) -> DataFrame:
    from latentspark.operators.snapshot import materialiser

    cut = materialiser(spark)
    docs = labelled(spark, sf)
    tok = T.tokenise(docs.select("doc_id", "text")).persist()
    words = X.bag_of_words(tok) if kind != "topics" else None
    topics = None
    if kind != "bow":
        vocab = T.build_vocab(tok, 5)
        v = vocab.count()
        z = cut(lda.init_topics(T.to_ids(tok, vocab), 8))
        for e in range(sweeps):
            z = cut(lda.sweep_frozen(z, 8, v, e + 1, exact=False))
        topics = X.topic_shares(lda.theta(lda.count_doc_topic(z), 8), 8)
    return X.evaluate_roc(X.features(kind, words, topics), docs.select("doc_id", F.col("quality").alias("label")))


@query()
def roc_bow(spark, sf):
    return _roc(spark, sf, "bow")


@query()
def roc_topics(spark, sf):
    return _roc(spark, sf, "topics")


@query()
def roc_both(spark, sf):
    return _roc(spark, sf, "both")


UP = "('0x' || substr(md5('17:{e}:' || user_id || ':' || d), 1, 13))::BIGINT / 4503599627370496.0::DOUBLE"
PLANTED = f"""WITH u AS (SELECT user_id, d FROM (SELECT DISTINCT user_id FROM events), range(0, 30) r(d)),
f AS (SELECT *, CASE WHEN d = 0 THEN ({UP.format(e=0)} < 5e-1)::INTEGER ELSE ({UP.format(e=0)} < 4e-2)::INTEGER END AS flip FROM u),
s AS (SELECT *, sum(flip) OVER (PARTITION BY user_id ORDER BY d) % 2 AS state FROM f),
n AS (SELECT user_id, d, ({UP.format(e=1)} < 35e-2 + 3e-1 * state)::INTEGER + ({UP.format(e=2)} < 35e-2 + 3e-1 * state)::INTEGER + ({UP.format(e=3)} < 35e-2 + 3e-1 * state)::INTEGER AS a FROM s),
h AS (SELECT x.user_id, x.d, x.a::DOUBLE AS words, round(sum(y.a * pow(8e-1, x.d - y.d)), 9) AS profile, max(z.a) >= 2 AS label FROM n x JOIN n y ON y.user_id = x.user_id AND y.d <= x.d JOIN n z ON z.user_id = x.user_id AND z.d = x.d + 1 GROUP BY ALL),
l AS (SELECT 'words' AS features, words AS score, label::INTEGER AS label FROM h UNION ALL SELECT 'profile', profile, label::INTEGER FROM h),
r AS (SELECT features, label, rank() OVER (PARTITION BY features ORDER BY score) + (count(*) OVER (PARTITION BY features, score) - 1) / 2 AS r FROM l)
SELECT features, sum(label)::BIGINT AS positives, sum(1 - label)::BIGINT AS negatives, round((sum(r) FILTER (label = 1) - sum(label) * (sum(label) + 1) / 2) / (sum(label) * sum(1 - label)::DOUBLE), 6) AS auc FROM r GROUP BY features"""


@query(PLANTED)
def roc_planted(spark, sf):
    """Users with planted, slowly changing interest: today's actions against the decayed profile as predictors of tomorrow."""
    from pyspark.sql import Window as W

    from latentspark.functions.rng import uniform

    u = load(spark, sf, "events").select("user_id").distinct().withColumn("d", F.explode(F.sequence(F.lit(0), F.lit(29))))
    draw = lambda e: uniform(17, e, "user_id", "d")
    w = W.partitionBy("user_id").orderBy("d")
    flip = (draw(0) < F.when(F.col("d") == 0, 0.5).otherwise(0.04)).cast("int")
    s = u.withColumn("state", F.sum(flip).over(w) % 2)
    n = s.select("user_id", F.col("d").alias("day_idx"), sum(((draw(e) < 0.35 + 0.3 * F.col("state")).cast("int") for e in (2, 3)), (draw(1) < 0.35 + 0.3 * F.col("state")).cast("int")).alias("n"))
    past = P.decayed_past(n, ["user_id"], DECAY)
    h = n.join(past, ["user_id", "day_idx"]).withColumn("label", (F.lead("n").over(W.partitionBy("user_id").orderBy("day_idx")) >= 2).cast("int")).where("label IS NOT NULL")
    each = F.explode(F.array(F.struct(F.lit("words").alias("features"), F.col("n").cast("double").alias("score")), F.struct(F.lit("profile").alias("features"), F.round(F.col("n") + F.col("past"), 9).alias("score"))))
    return metrics.roc_area(h.select(each.alias("e"), "label").select("e.features", "e.score", "label"), "features")


@query("""WITH m AS (SELECT event_type AS word, count(*)::DOUBLE / (SELECT count(*) FROM events) AS phi FROM events GROUP BY 1), t AS (SELECT user_id, word, c / sum(c) OVER (PARTITION BY user_id) AS theta FROM (SELECT user_id, event_type AS word, count(*)::DOUBLE AS c FROM events GROUP BY user_id, event_type)),
s AS (SELECT user_id, word, 5e-1 * theta + 5e-1 * phi AS score FROM (SELECT DISTINCT user_id FROM events) u CROSS JOIN m LEFT JOIN t USING (user_id, word) WHERE theta IS NOT NULL)
SELECT user_id, word, round(score, 6) AS score, row_number() OVER (PARTITION BY user_id ORDER BY round(score, 9) DESC, word)::INTEGER AS rank FROM s QUALIFY rank <= 2""")
def next_action_topk(spark, sf):
    """Next-action scores from a frozen model: half the user's own shares, half the global ones; two best."""
    from pyspark.sql import Window as W

    e = events(spark, sf)
    n = e.groupBy("user_id", F.col("event_type").alias("word")).agg(F.count(F.lit(1)).alias("n"))
    total = e.agg(F.count(F.lit(1)).alias("total"))
    phi = F.broadcast(n.groupBy("word").agg(F.sum("n").alias("m")).join(F.broadcast(total)).select("word", (F.col("m") / F.col("total")).alias("phi")))  # one row for each action
    s = n.withColumn("theta", F.col("n") / F.sum("n").over(W.partitionBy("user_id"))).join(phi, "word").withColumn("score", 0.5 * F.col("theta") + 0.5 * F.col("phi"))
    w = W.partitionBy("user_id").orderBy(F.round("score", 9).desc(), "word")
    return s.withColumn("rank", F.row_number().over(w)).where("rank <= 2").select("user_id", "word", F.round("score", 6).alias("score"), "rank")


@query(f"""WITH {DAYS}, c AS (SELECT word, z, count(*) AS n FROM z0 WHERE day_idx = 0 GROUP BY ALL), b AS (SELECT word, arg_max(z, n * 10 - z) AS topic FROM c GROUP BY word)
SELECT user_id, day_idx, pos::INTEGER AS pos, topic FROM z0 JOIN b USING (word) WHERE day_idx = 1""")
def annotate_events(spark, sf):
    """Each action of the second day gets its likeliest interest from the first day's model."""
    z = start(spark, sf).persist()
    c = z.where("day_idx = 0").groupBy("word", "z").agg(F.count(F.lit(1)).alias("n"))
    best = F.broadcast(c.groupBy("word").agg(F.max_by("z", F.col("n") * 10 - F.col("z")).alias("topic")))  # one row for each action
    return z.where("day_idx = 1").join(best, "word").select("user_id", "day_idx", "pos", "topic")
