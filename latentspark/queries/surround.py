"""Queries over the operators around the samplers."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window as W, functions as F

from latentspark.functions import special
from latentspark.functions.rng import uniform
from latentspark.operators import localstate as L, metrics, relops as R, snapshot as S
from latentspark.queries import topics as Q
from latentspark.registry import query
from latentspark.sources import tables as T
from latentspark.sources.tables import load

TOK = Q.TOK


@query("SELECT user_id, event_type FROM events WHERE ts >= TIMESTAMP '2024-01-05' AND ts < TIMESTAMP '2024-01-12'")
def scan_prune(spark, sf):
    e = load(spark, sf, "events")
    return e.where((F.col("ts") >= F.lit("2024-01-05").cast("timestamp_ntz")) & (F.col("ts") < F.lit("2024-01-12").cast("timestamp_ntz"))).select("user_id", "event_type")


@query("SELECT doc_id, lang FROM documents WHERE ('0x' || substr(md5('21:0:' || doc_id), 1, 13))::BIGINT / 4503599627370496.0::DOUBLE < 2e-1")
def sample_hash(spark, sf):
    return R.hash_sample(load(spark, sf, "documents").select("doc_id", "lang"), 0.2, 21, "doc_id")


@query("SELECT round(avg(u), 6) AS mean, round(var_samp(u), 6) AS var, round(min(u), 6) AS least, round(max(u), 6) AS most FROM (SELECT ('0x' || substr(md5('1:0:' || p_partkey), 1, 13))::BIGINT / 4503599627370496.0::DOUBLE AS u FROM part)")
def rng_moments(spark, sf):
    u = load(spark, sf, "part").select(uniform(1, 0, "p_partkey").alias("u"))
    return u.agg(F.round(F.avg("u"), 6).alias("mean"), F.round(F.var_samp("u"), 6).alias("var"), F.round(F.min("u"), 6).alias("least"), F.round(F.max("u"), 6).alias("most"))


@query("SELECT o_custkey AS doc_id, l_partkey AS word_id, count(*)::BIGINT AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL")
def basket_bags(spark, sf):
    return T.baskets(load(spark, sf, "lineitem"), load(spark, sf, "orders"))


@query("WITH b AS (SELECT o_custkey AS d, l_partkey AS w, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL) SELECT w AS word_id, floor(('0x' || substr(md5('7:0:' || d || ':' || w), 1, 13))::BIGINT / 4503599627370496.0::DOUBLE * 4)::INTEGER AS topic, sum(n)::BIGINT AS n FROM b GROUP BY ALL")
def basket_nwk(spark, sf):
    """Part-topic counts of the baskets, a topic for each (customer, part)."""
    b = T.baskets(load(spark, sf, "lineitem"), load(spark, sf, "orders")).withColumn("topic", F.floor(uniform(7, 0, "doc_id", "word_id") * 4).cast("int"))
    return b.groupBy("word_id", "topic").agg(F.sum("n").alias("n"))


JOINED = "SELECT lang, count(*)::BIGINT AS n, sum(voc.n)::BIGINT AS weight FROM tok JOIN voc USING (word) JOIN documents USING (doc_id) GROUP BY lang"


@query(f"WITH {TOK}, j AS ({JOINED}) SELECT hint, j.* FROM j, (SELECT unnest(['broadcast', 'shuffle_hash', 'merge']) AS hint)")
def join_hints(spark, sf):
    tok = Q.tokens(spark, sf)
    vocab = T.build_vocab(tok, 20).select("word", F.col("n").alias("weight"))
    docs = load(spark, sf, "documents").select("doc_id", "lang")
    out = None
    for hint in ("broadcast", "shuffle_hash", "merge"):
        j = tok.join(vocab.hint(hint), "word").join(docs, "doc_id").groupBy("lang").agg(F.count(F.lit(1)).alias("n"), F.sum("weight").alias("weight")).withColumn("hint", F.lit(hint))
        out = j if out is None else out.unionByName(j)
    return out


@query(f"WITH {TOK} {JOINED}")
def join_salted(spark, sf):
    """Heavy words spread over salts; the heaviest are found first, at most total / threshold of them."""
    tok = Q.tokens(spark, sf)
    vocab = T.build_vocab(tok, 20).select("word", F.col("n").alias("weight"))
    hot = vocab.where("weight > 2000").select("word")
    j = R.salted_join(tok, vocab, "word", 8, hot).join(load(spark, sf, "documents").select("doc_id", "lang"), "doc_id")
    return j.groupBy("lang").agg(F.count(F.lit(1)).alias("n"), F.sum("weight").alias("weight"))


BENCH = r"b AS (SELECT item_id, unnest(regexp_extract_all(lower(text), '\p{L}+')) AS word FROM benchmark)"


@query(f"WITH {TOK}, {BENCH} SELECT item_id, count(*)::BIGINT AS n FROM b SEMI JOIN voc USING (word) GROUP BY item_id")
def vocab_semi(spark, sf):
    b = T.tokenise(load(spark, sf, "benchmark"), doc="item_id")
    return b.join(T.build_vocab(Q.tokens(spark, sf), 20), "word", "left_semi").groupBy(F.col("doc_id").alias("item_id")).agg(F.count(F.lit(1)).alias("n"))


@query(f"WITH {TOK}, {BENCH} SELECT item_id, count(*)::BIGINT AS n FROM b ANTI JOIN voc USING (word) GROUP BY item_id")
def vocab_anti(spark, sf):
    b = T.tokenise(load(spark, sf, "benchmark"), doc="item_id")
    return b.join(T.build_vocab(Q.tokens(spark, sf), 20), "word", "left_anti").groupBy(F.col("doc_id").alias("item_id")).agg(F.count(F.lit(1)).alias("n"))


@query("SELECT a.user_id, a.event_id AS click, b.event_id AS purchase FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 24 HOUR")
def interval_join(spark, sf):
    e = load(spark, sf, "events").select("user_id", "event_id", "event_type", "ts")
    a = e.where("event_type = 'click'").select("user_id", F.col("event_id").alias("click"), F.col("ts").alias("a"))
    b = e.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase"), F.col("ts").alias("b"))
    return R.interval_join(a, b, ["user_id"], "a", "b", 86400).select("user_id", "click", "purchase")


ASOF = """WITH v AS (SELECT l_partkey AS key, o_orderdate AS "at", sum(l_quantity) AS q FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL),
c AS (SELECT key, "at", sum(q) OVER (PARTITION BY key ORDER BY "at") AS val FROM v), r AS (SELECT DISTINCT l_partkey AS key, l_shipdate AS "at" FROM lineitem)
SELECT r.key, r."at"::VARCHAR AS "at", c.val FROM r ASOF LEFT JOIN c ON r.key = c.key AND r."at" >= c."at" """


@query(ASOF)
def asof_master(spark, sf):
    """The newest master value of a part at every read time."""
    li, o = load(spark, sf, "lineitem"), load(spark, sf, "orders")
    v = li.join(o, F.col("l_orderkey") == F.col("o_orderkey")).groupBy(F.col("l_partkey").alias("key"), F.col("o_orderdate").alias("at")).agg(F.sum("l_quantity").alias("q"))
    c = v.select("key", "at", F.sum("q").over(W.partitionBy("key").orderBy("at")).alias("val"))
    reads = li.select(F.col("l_partkey").alias("key"), F.col("l_shipdate").alias("at")).distinct()
    return R.asof_join(reads, c, "key", "at", "val").select("key", F.date_format("at", "yyyy-MM-dd HH:mm:ss").alias("at"), "val")


@query("""WITH w AS (SELECT p_size AS j, count(*)::DOUBLE AS n FROM part GROUP BY 1), c AS (SELECT j, sum(n) OVER (ORDER BY j) / (SELECT sum(n) FROM w) AS hi FROM w)
SELECT c_custkey AS id, (SELECT min(j) FROM c WHERE c.hi > ('0x' || substr(md5('4:0:' || c_custkey), 1, 13))::BIGINT / 4503599627370496.0::DOUBLE)::INTEGER AS j FROM customer""")
def draw_range_join(spark, sf):
    weights = load(spark, sf, "part").groupBy(F.col("p_size").alias("j")).agg(F.count(F.lit(1)).cast("double").alias("n"))
    draws = load(spark, sf, "customer").select(F.col("c_custkey").alias("id"), uniform(4, 0, "c_custkey").alias("u"))
    return R.draw_by_intervals(draws, weights, "j", "n", "u").select("id", F.col("j").cast("int").alias("j"))


@query("WITH d AS (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem) SELECT a.l_partkey AS a, b.l_partkey AS b, count(*)::BIGINT AS n FROM d a JOIN d b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey GROUP BY ALL HAVING count(*) >= 2")
def cooc_pairs(spark, sf):
    return R.pairs_in_group(load(spark, sf, "lineitem"), "l_orderkey", "l_partkey", 2)


@query("SELECT c_custkey, o_orderkey, o_totalprice FROM customer, LATERAL (SELECT o_orderkey, o_totalprice FROM orders WHERE o_custkey = c_custkey ORDER BY o_totalprice DESC, o_orderkey LIMIT 3)")
def lateral_topn(spark, sf):
    o = load(spark, sf, "orders").select("o_custkey", "o_orderkey", "o_totalprice")
    top = R.top_per_group(o, ["o_custkey"], [F.desc("o_totalprice"), F.asc("o_orderkey")], 3)
    return load(spark, sf, "customer").select("c_custkey").join(top, F.col("c_custkey") == F.col("o_custkey")).select("c_custkey", "o_orderkey", "o_totalprice")


@query("SELECT event_type, count(*)::BIGINT AS n, round(sum(value), 4) AS total, round(avg(value), 6) AS mean, round(var_samp(value), 6) AS var, count(DISTINCT user_id)::BIGINT AS users FROM events GROUP BY 1")
def agg_basic(spark, sf):
    e = load(spark, sf, "events")
    return e.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("total"), F.round(F.avg("value"), 6).alias("mean"), F.round(F.var_samp("value"), 6).alias("var"), F.count_distinct("user_id").alias("users"))


@query("SELECT user_id, count(DISTINCT event_type)::BIGINT AS kinds, count(DISTINCT ts::DATE)::BIGINT AS days FROM events GROUP BY 1")
def agg_distinct(spark, sf):
    return load(spark, sf, "events").groupBy("user_id").agg(F.count_distinct("event_type").alias("kinds"), F.count_distinct(F.to_date("ts")).alias("days"))


@query("SELECT (ts::DATE - DATE '2024-01-01')::INTEGER AS day_idx, " + ", ".join(f"(count(*) FILTER (event_type = '{s}'))::BIGINT AS {s}" for s in ("click", "error", "purchase", "signup", "view")) + " FROM events GROUP BY 1")
def agg_pivot(spark, sf):
    e = load(spark, sf, "events").select(T.day_index(F.col("ts")).alias("day_idx"), "event_type")
    return e.groupBy("day_idx").pivot("event_type", ["click", "error", "purchase", "signup", "view"]).count().fillna(0)


@query("SELECT event_type, dayofweek(ts)::INTEGER AS weekday, count(*)::BIGINT AS n FROM events GROUP BY CUBE (event_type, weekday)")
def cube_events(spark, sf):
    e = load(spark, sf, "events").select("event_type", (F.dayofweek("ts") - 1).alias("weekday"))
    return e.cube("event_type", "weekday").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT lang, source, count(*)::BIGINT AS n, sum(n_chars)::BIGINT AS chars FROM documents GROUP BY GROUPING SETS ((lang), (source), ())")
def grouping_sets_lang_source(spark, sf):
    d = load(spark, sf, "documents").select("lang", "source", "n_chars")
    return spark.sql("SELECT lang, source, count(*) AS n, sum(n_chars) AS chars FROM {d} GROUP BY GROUPING SETS ((lang), (source), ())", d=d)


@query("SELECT user_id, (ts::DATE - DATE '2024-01-01')::INTEGER AS day_idx, n, rank() OVER w AS r, dense_rank() OVER w AS dr, row_number() OVER (PARTITION BY ts::DATE ORDER BY n DESC, user_id) AS rn, ntile(4) OVER (PARTITION BY ts::DATE ORDER BY n DESC, user_id) AS q FROM (SELECT user_id, ts::DATE AS ts, count(*)::BIGINT AS n FROM events GROUP BY ALL) WINDOW w AS (PARTITION BY ts::DATE ORDER BY n DESC)".replace("rank() OVER w AS r", "(rank() OVER w)::INTEGER AS r").replace("dense_rank() OVER w AS dr", "(dense_rank() OVER w)::INTEGER AS dr"))
def win_rank(spark, sf):
    n = load(spark, sf, "events").groupBy("user_id", T.day_index(F.col("ts")).alias("day_idx")).agg(F.count(F.lit(1)).alias("n"))
    w, o = W.partitionBy("day_idx").orderBy(F.desc("n")), W.partitionBy("day_idx").orderBy(F.desc("n"), "user_id")
    return n.select("user_id", "day_idx", "n", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"), F.row_number().over(o).cast("long").alias("rn"), F.ntile(4).over(o).cast("long").alias("q"))


@query("SELECT event_id, user_id, epoch_us(ts) - epoch_us(lag(ts) OVER w) AS gap_us, first(event_type) OVER w AS first_type, lead(event_type) OVER w AS next_type FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def win_lag(spark, sf):
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    us = F.unix_micros(F.col("ts").cast("timestamp"))
    return load(spark, sf, "events").select("event_id", "user_id", (us - F.lag(us).over(w)).alias("gap_us"), F.first("event_type").over(w).alias("first_type"), F.lead("event_type").over(w).alias("next_type"))


@query("SELECT event_id, (count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 7 DAY PRECEDING AND CURRENT ROW))::BIGINT AS n FROM events")
def win_range_7d(spark, sf):
    us = F.unix_micros(F.col("ts").cast("timestamp"))
    w = W.partitionBy("user_id").orderBy("us").rangeBetween(-7 * 86_400_000_000, 0)
    return load(spark, sf, "events").select("event_id", "user_id", us.alias("us")).select("event_id", F.count(F.lit(1)).over(w).alias("n"))


@query(f"WITH {TOK} SELECT word, n::BIGINT AS n FROM voc ORDER BY n DESC, word LIMIT 20")
def topk_global(spark, sf):
    return T.build_vocab(Q.tokens(spark, sf), 20).orderBy(F.desc("n"), "word").limit(20).select("word", "n")


@query(f"WITH {TOK}, c AS (SELECT lang, word, count(*) AS n FROM tok JOIN documents USING (doc_id) GROUP BY ALL) SELECT lang, word, n::BIGINT AS n, row_number() OVER (PARTITION BY lang ORDER BY n DESC, word)::INTEGER AS rank FROM c QUALIFY rank <= 5")
def topk_per_group(spark, sf):
    c = Q.tokens(spark, sf).join(load(spark, sf, "documents").select("doc_id", "lang"), "doc_id").groupBy("lang", "word").agg(F.count(F.lit(1)).alias("n"))
    return R.top_per_group(c, ["lang"], [F.desc("n"), F.asc("word")], 5)


@query(f"WITH {Q.Z0}{Q.sweep_sql('t0', 't1', 1)} SELECT doc_id, pos::INTEGER AS pos, t1.z FROM t1 JOIN t0 USING (doc_id, pos) WHERE t0.z <> t1.z")
def set_changed_z(spark, sf):
    from latentspark.operators import lda

    z, vocab = Q.start(spark, sf)
    new = lda.sweep_frozen(z, Q.K, Q.v_size(vocab), 1, Q.SEED)
    cols = ["doc_id", "pos", "z"]
    return R.changed_keys(new.select(*cols), z.select(*cols))


@query(f"WITH {TOK}, l AS (SELECT DISTINCT lang, word FROM tok JOIN documents USING (doc_id)) SELECT word FROM l WHERE lang = 'en' INTERSECT SELECT word FROM l WHERE lang = 'de'")
def set_common_vocab(spark, sf):
    l = Q.tokens(spark, sf).join(load(spark, sf, "documents").select("doc_id", "lang"), "doc_id")  # noqa: E741
    return l.where("lang = 'en'").select("word").intersect(l.where("lang = 'de'").select("word"))


@query(r"""WITH a AS (SELECT page_id, regexp_replace(regexp_replace(regexp_replace(html, '(?is)<script[^>]*>.*?</script>|<style[^>]*>.*?</style>', ' ', 'g'), '(?s)<!--.*?-->', ' ', 'g'), '(?s)<[^>]*>', ' ', 'g') AS t FROM pages)
SELECT page_id, len(regexp_extract_all(lower(replace(replace(replace(replace(t, '&lt;', '<'), '&gt;', '>'), '&quot;', '"'), '&amp;', '&')), '\p{L}+'))::BIGINT AS words FROM a""")
def pages_text(spark, sf):
    t = T.tokenise(T.html_text(load(spark, sf, "pages")), doc="page_id")
    pages = load(spark, sf, "pages").select("page_id")
    n = t.groupBy(F.col("doc_id").alias("page_id")).agg(F.count(F.lit(1)).alias("words"))
    return pages.join(n, "page_id", "left").fillna(0, ["words"])


@query("SELECT event_id, (ts::DATE - DATE '2024-01-01')::INTEGER AS day_idx, dayofweek(ts)::INTEGER AS weekday, hour(ts)::INTEGER AS hour, (date_trunc('month', ts)::DATE)::VARCHAR AS month FROM events")
def date_parts(spark, sf):
    e = load(spark, sf, "events")
    return e.select("event_id", T.day_index(F.col("ts")).alias("day_idx"), (F.dayofweek("ts") - 1).alias("weekday"), F.hour("ts").alias("hour"), F.to_date(F.date_trunc("month", "ts")).cast("string").alias("month"))


LSE = "SELECT user_id, round(max(value) + ln(sum(exp(value - m))), 6) AS lse FROM (SELECT user_id, value, max(value) OVER (PARTITION BY user_id) AS m FROM events) GROUP BY user_id"


@query(LSE)
def math_lse(spark, sf):
    e = load(spark, sf, "events").select("user_id", "value", F.max("value").over(W.partitionBy("user_id")).alias("m"))
    return e.groupBy("user_id").agg(F.round(F.max("value") + F.log(F.sum(F.exp(F.col("value") - F.col("m")))), 6).alias("lse"))


@query(LSE)
def udaf_lse(spark, sf):
    return load(spark, sf, "events").groupBy("user_id").agg(F.round(special.lse_udaf("value"), 6).alias("lse"))


@query("SELECT n::INTEGER AS n, round(lgamma(n + 5e-1), 6) AS vec, round(lgamma(n + 5e-1), 6) AS expr FROM range(0, 201) t(n)")
def udf_lgamma(spark, sf):
    n = spark.range(201).select(F.col("id").cast("int").alias("n"))
    return n.select("n", F.round(special.lgamma_udf(F.col("n") + 0.5), 6).alias("vec"), F.round(special.lgamma(F.col("n") + 0.5), 6).alias("expr"))


@query("SELECT a.vec_id, round((SELECT sum(x::DOUBLE * y::DOUBLE) FROM (SELECT unnest(a.embedding) AS x, unnest(b.embedding) AS y)), 5) AS dot FROM embeddings a JOIN embeddings b ON b.vec_id = a.vec_id + 1")
def arr_dot(spark, sf):
    e = load(spark, sf, "embeddings")
    b = e.select((F.col("vec_id") - 1).alias("vec_id"), F.col("embedding").alias("other"))
    dot = F.aggregate(F.zip_with("embedding", "other", lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda a, x: a + x)
    return e.join(b, "vec_id").select("vec_id", F.round(dot, 5).alias("dot"))


@query("WITH a AS (SELECT o_custkey AS key, o_orderpriority AS c, count(*) AS n FROM orders GROUP BY ALL), b AS (SELECT o_custkey AS key, o_orderpriority AS c, count(*) AS n FROM orders WHERE o_orderstatus = 'F' GROUP BY ALL) SELECT key, c, (a.n - coalesce(b.n, 0))::BIGINT AS delta FROM a LEFT JOIN b USING (key, c) WHERE a.n <> coalesce(b.n, 0)")
def map_diff(spark, sf):
    from latentspark.operators.groups import sparse_diff

    as_map = lambda df: df.groupBy("o_custkey", "o_orderpriority").agg(F.count(F.lit(1)).alias("n")).groupBy("o_custkey").agg(F.map_from_entries(F.collect_list(F.struct("o_orderpriority", "n"))).alias("m"))
    o = load(spark, sf, "orders")
    j = as_map(o).join(as_map(o.where("o_orderstatus = 'F'")).withColumnRenamed("m", "b"), "o_custkey", "left")
    empty = F.expr("map_from_arrays(array(), array())").cast("map<string,bigint>")
    return j.select(F.col("o_custkey").alias("key"), F.explode(sparse_diff(F.col("m"), F.coalesce("b", empty))).alias("c", "delta"))


@query("SELECT ((props->>'k')::INTEGER // 10)::INTEGER AS decade, count(*)::BIGINT AS n FROM events GROUP BY 1")
def json_props(spark, sf):
    k = F.from_json("props", "k INT")["k"]
    return load(spark, sf, "events").groupBy(F.floor(k / 10).cast("int").alias("decade")).agg(F.count(F.lit(1)).alias("n"))


@query("""WITH n AS (SELECT l_partkey AS key, count(*)::BIGINT AS n FROM lineitem GROUP BY 1), c AS (SELECT key, n, r, ('0x' || substr(md5(r || ':' || key), 1, 8))::BIGINT % 256 AS cell FROM n, range(0, 4) t(r)),
s AS (SELECT r, cell, sum(n)::BIGINT AS total FROM c GROUP BY 1, 2) SELECT key, max(n) AS n, min(total) AS estimate FROM c JOIN s USING (r, cell) GROUP BY key""")
def sketch_count_min(spark, sf):
    """Line items of a part, exact and by a count-min sketch of 1,024 cells."""
    return R.count_min(load(spark, sf, "lineitem").select("l_partkey"), "l_partkey")


@query("SELECT c_custkey, c_name FROM customer c WHERE EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > 300000)")
def sql_exists(spark, sf):
    """SQL with frames and a parameter in it: a correlated EXISTS becomes a semi join."""
    text = "SELECT c_custkey, c_name FROM {c} c WHERE EXISTS (SELECT 1 FROM {o} o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > :least)"
    return spark.sql(text, args={"least": 300000}, c=load(spark, sf, "customer"), o=load(spark, sf, "orders"))


@query("SELECT o_orderkey, o_custkey FROM orders o WHERE o_totalprice > 1.5 * (SELECT avg(i.o_totalprice) FROM orders i WHERE i.o_custkey = o.o_custkey)")
def sql_correlated(spark, sf):
    """Orders well above their customer's mean: a correlated scalar subquery becomes an aggregate and a join."""
    text = "SELECT o_orderkey, o_custkey FROM {a} o WHERE o_totalprice > :times * (SELECT avg(i.o_totalprice) FROM {b} i WHERE i.o_custkey = o.o_custkey)"
    orders = load(spark, sf, "orders").select("o_orderkey", "o_custkey", "o_totalprice")
    return spark.sql(text, args={"times": 1.5}, a=orders, b=orders.select("o_custkey", "o_totalprice"))


@query()
def approx_vocab(spark, sf):
    """Sketches beside exact values: distinct words and the median document length."""
    t = Q.tokens(spark, sf)
    d = load(spark, sf, "documents").agg(F.percentile_approx(F.length("text"), 0.5, 1000).alias("median_chars"))
    return t.agg(F.approx_count_distinct("word", 0.02).alias("approx"), F.count_distinct("word").alias("exact")).join(F.broadcast(d))


@query("WITH o AS (SELECT c::INTEGER AS client, s::INTEGER AS server, (row_number() OVER (PARTITION BY c ORDER BY md5(c || ':' || s)) - 1) AS pos FROM range(0, 16) a(c), range(0, 16) b(s)) SELECT client, (pos // 4)::INTEGER AS slot, server FROM o")
def udtf_slots(spark, sf):
    from latentspark.functions.udtf import expand_slots

    spark.udtf.register("expand_slots", expand_slots)
    return spark.sql("SELECT s.client, s.slot, s.server FROM range(16) r, LATERAL expand_slots(CAST(r.id AS INT), 16, 4) s")


@query("""WITH u AS (SELECT i, ('0x' || substr(md5('5:0:' || i), 1, 13))::BIGINT / 4503599627370496e0 AS a, ('0x' || substr(md5('5:1:' || i), 1, 13))::BIGINT / 4503599627370496e0 AS b, ('0x' || substr(md5('5:2:' || i), 1, 13))::BIGINT / 4503599627370496e0 AS c FROM range(0, 300) r(i)),
t AS (SELECT *, floor(a * 3)::INTEGER AS truth, sqrt(-2 * ln(1 - b)) AS r FROM u)
SELECT i::INTEGER AS id, round(CASE truth WHEN 1 THEN 6 ELSE 0 END + r * cos(2 * pi() * c), 9) AS x, round(CASE truth WHEN 2 THEN 6 ELSE 0 END + r * sin(2 * pi() * c), 9) AS y, truth FROM t""")
def udtf_planted(spark, sf):
    from latentspark.functions.udtf import planted_mixture

    spark.udtf.register("planted_mixture", planted_mixture)
    return spark.sql("SELECT id, round(x, 9) AS x, round(y, 9) AS y, truth FROM planted_mixture(300, 5)")


# --- local state, snapshots ---------------------------------------------------------------------------


@query(f"WITH {Q.Z0} SELECT doc_id, count(*)::BIGINT AS n, sum(z)::BIGINT AS z_sum, sum(word_id)::BIGINT AS w_sum FROM t0 GROUP BY doc_id")
def local_zip_check(spark, sf):
    """Evidence and assignments from two bucketed tables, joined without an exchange."""
    import uuid

    from latentspark.operators import lda

    z, _ = Q.start(spark, sf)
    local = lda.to_local(z, 8)
    store = L.LocalStore(spark, f"zip_{uuid.uuid4().hex[:12]}")
    store.write_evidence(local.select("doc_id", "words"))
    store.write_z(local.select("doc_id", "z"), 0)
    total = lambda c: F.aggregate(c, F.lit(0).cast("long"), lambda a, x: a + x)
    return store.read(0).select("doc_id", F.size("words").cast("long").alias("n"), total("z").alias("z_sum"), total("words").alias("w_sum"))


@query(f"WITH {TOK}, n AS (SELECT count(*) AS n FROM tok JOIN voc USING (word)) SELECT 'mutable' AS mode, (n * 6 * 3)::BIGINT AS read, (n * 2 * 3)::BIGINT AS written FROM n UNION ALL SELECT 'full', (n * 6 * 3)::BIGINT, (n * 6 * 3)::BIGINT FROM n")
def local_bytes(spark, sf):
    ids, _ = Q.corpus(spark, sf)
    return L.modelled_bytes(ids.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n")), 3)


@query("WITH p AS (SELECT (('0x' || substr(md5(l_orderkey::VARCHAR), 1, 8))::BIGINT % 8)::INTEGER AS partition, ('0x' || substr(md5(l_partkey::VARCHAR), 1, 8))::BIGINT % 8 AS q FROM lineitem) SELECT partition, (count(*) FILTER (partition = q))::BIGINT AS internal, (count(*) FILTER (partition <> q))::BIGINT AS cross FROM p GROUP BY 1".replace("AS cross FROM", 'AS "cross" FROM'))
def locality_orders(spark, sf):
    return L.locality_report(load(spark, sf, "lineitem").select(F.col("l_orderkey").alias("src"), F.col("l_partkey").alias("dst")), 8)


@query(f"WITH {Q.Z0} SELECT word_id::INTEGER AS word_id, z AS topic, count(*)::BIGINT AS n FROM t0 GROUP BY ALL")
def snap_roundtrip(spark, sf):
    """Counts written as a snapshot and restored."""
    import uuid

    from latentspark.operators import lda

    z, _ = Q.start(spark, sf)
    path = f"{S.shared_dir(spark)}/snap-{uuid.uuid4().hex}"
    S.write_snapshot(path, 1, {"word_topic": lda.count_word_topic(z)})
    return S.restore(spark, path)[1]["word_topic"]


@query(f"WITH {Q.Z0} SELECT word_id::INTEGER AS word_id, z AS topic, count(*)::BIGINT AS n FROM t0 GROUP BY ALL")
def snap_rebuild(spark, sf):
    """The same counts rebuilt from local assignments."""
    from latentspark.operators import lda

    z, _ = Q.start(spark, sf)
    return S.rebuild_globals(lda.to_local(z, 8))


@query("SELECT n::INTEGER AS machines, round(sqrt(2 * 3e0 * 43200 / n), 4) AS interval, round(3e0 / sqrt(2 * 3e0 * 43200 / n) + (sqrt(2 * 3e0 * 43200 / n) / 2 + 3) / (43200e0 / n), 6) AS overhead FROM (SELECT unnest([100, 300, 1000]) AS n)")
def checkpoint_plan(spark, sf):
    """Minutes: one failure of a machine in a month, three minutes to write or to read."""
    rows = [(n, *S.checkpoint_plan(43200.0, 3.0, n, 3.0).values()) for n in (100, 300, 1000)]
    return spark.createDataFrame(rows, "machines int, interval double, overhead double").select("machines", F.round("interval", 4).alias("interval"), F.round("overhead", 6).alias("overhead"))


@query(f"WITH {Q.Z0} SELECT 'assignments' AS state, count(*)::BIGINT AS n_rows, 4::BIGINT AS n_columns FROM t0 UNION ALL SELECT 'word_topic', count(*)::BIGINT, 3 FROM (SELECT DISTINCT word_id, z FROM t0) UNION ALL SELECT 'doc_topic', count(*)::BIGINT, 3 FROM (SELECT DISTINCT doc_id, z FROM t0)")
def state_footprint(spark, sf):
    from latentspark.operators import lda

    z, _ = Q.start(spark, sf)
    return metrics.footprint(assignments=z, word_topic=lda.count_word_topic(z), doc_topic=lda.count_doc_topic(z))


@query("WITH t AS (SELECT (user_id % 2)::INTEGER AS run, (ts::DATE - DATE '2024-01-01')::INTEGER AS epoch, sum(value) AS v FROM events GROUP BY ALL), c AS (SELECT run, epoch, sum(v) OVER (PARTITION BY run ORDER BY epoch) AS value FROM t) SELECT run, min(epoch)::INTEGER AS epoch FROM c WHERE value >= 20000 GROUP BY run")
def conv_speedup(spark, sf):
    """First step of each run at which a trace reaches a level."""
    e = load(spark, sf, "events").groupBy((F.col("user_id") % 2).cast("int").alias("run"), T.day_index(F.col("ts")).alias("epoch")).agg(F.sum("value").alias("v"))
    t = e.select("run", "epoch", F.sum("v").over(W.partitionBy("run").orderBy("epoch")).alias("value"))
    return metrics.iters_to_reach(t, 20000.0, "run")


@query("WITH d AS (SELECT (ts::DATE - DATE '2024-01-01')::INTEGER + 1 AS days, count(*) AS n FROM events GROUP BY 1), c AS (SELECT days, sum(n) OVER (ORDER BY days) AS total FROM d) SELECT round(regr_slope(total, days), 4) AS slope, round(regr_r2(total, days), 6) AS r2 FROM c")
def scaling_fit(spark, sf):
    """Linear fit of cumulated work against days, as used on measured sweep times."""
    d = load(spark, sf, "events").groupBy((T.day_index(F.col("ts")) + 1).alias("days")).agg(F.count(F.lit(1)).alias("n"))
    c = d.select("days", F.sum("n").over(W.orderBy("days")).alias("total"))  # one row for each day
    return c.agg(F.round(F.regr_slope("total", "days"), 4).alias("slope"), F.round(F.regr_r2("total", "days"), 6).alias("r2"))

