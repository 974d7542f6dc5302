"""Topic model queries."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from latentspark.operators import lda, metrics
from latentspark.operators.snapshot import materialiser
from latentspark.registry import query
from latentspark.sources import tables as T

K, SEED = 4, 7
U = "('0x' || substr(md5('{seed}:{epoch}:' || doc_id || ':' || pos), 1, 13))::BIGINT / 4503599627370496.0::DOUBLE"

TOK = r"""
raw AS (SELECT doc_id, regexp_extract_all(lower(text), '\p{L}+') AS ws FROM documents),
tok AS (SELECT doc_id, unnest(range(0, len(ws))) AS pos, unnest(ws) AS word FROM raw),
voc AS (SELECT word, row_number() OVER (ORDER BY count(*) DESC, word) - 1 AS word_id, count(*) AS n, count(DISTINCT doc_id) AS df FROM tok GROUP BY word HAVING count(*) >= 20)"""
Z0 = TOK + f""",
t0 AS (SELECT doc_id, pos, word_id, floor({U.format(seed=SEED, epoch=0)} * 4)::INTEGER AS z FROM tok JOIN voc USING (word))"""


def sweep_sql(source: str, out: str, epoch: int, model: str | None = None) -> str:
    """CTEs that draw ``out`` from ``source`` row by row of (token, topic); with ``model`` the word counts come from there."""
    m = model or source
    own = "(t.z = k)::INTEGER" if model is None else "0"
    return f""",
w_{out} AS (SELECT word_id, z AS k, count(*) AS n FROM {m} GROUP BY ALL),
d_{out} AS (SELECT doc_id, z AS k, count(*) AS n FROM {source} GROUP BY ALL),
k_{out} AS (SELECT k, count(z) AS n FROM range(0, 4) r(k) LEFT JOIN {m} ON z = k GROUP BY k),
q_{out} AS (SELECT t.doc_id, t.pos, t.word_id, t.z, k, floor((coalesce(d.n, 0) - (t.z = k)::INTEGER + 1e-1) * (coalesce(w.n, 0) - {own} + 1e-2) / (s.n - {own} + (SELECT count(*) FROM voc)::DOUBLE * 1e-2) * 1099511627776e0)::BIGINT AS q
  FROM {source} t CROSS JOIN k_{out} s LEFT JOIN w_{out} w USING (word_id, k) LEFT JOIN d_{out} d USING (doc_id, k)),
c_{out} AS (SELECT doc_id, pos, word_id, k, sum(q) OVER (PARTITION BY doc_id, pos ORDER BY k) AS c, sum(q) OVER (PARTITION BY doc_id, pos) AS total FROM q_{out}),
{out} AS (SELECT doc_id, pos, word_id, min(k)::INTEGER AS z FROM c_{out} WHERE c::DOUBLE > {U.format(seed=SEED, epoch=epoch)} * total OR k = 3 GROUP BY doc_id, pos, word_id)"""


def tokens(spark: SparkSession, sf: str) -> DataFrame:
    return T.tokenise(T.load(spark, sf, "documents").select("doc_id", "text"))


def corpus(spark: SparkSession, sf: str, min_count: int = 20) -> tuple[DataFrame, DataFrame]:
    tok = tokens(spark, sf)
    vocab = T.build_vocab(tok, min_count)
    return T.to_ids(tok, vocab), vocab


def start(spark: SparkSession, sf: str) -> tuple[DataFrame, DataFrame]:
    """Initial assignments, kept in memory while a query sweeps over them, and the vocabulary."""
    ids, vocab = corpus(spark, sf)
    return lda.init_topics(ids, K, SEED).persist(), vocab


def v_size(vocab: DataFrame) -> int:
    return vocab.count()


@query(f"WITH {TOK} SELECT word, count(*)::BIGINT AS n, count(DISTINCT doc_id)::BIGINT AS df FROM tok GROUP BY word")
def tok_counts(spark, sf):
    return tokens(spark, sf).groupBy("word").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("doc_id").alias("df"))


@query(f"WITH {TOK} SELECT word, word_id::INTEGER AS word_id, n::BIGINT AS n, df::BIGINT AS df FROM voc WHERE df <= 0.5 * (SELECT count(*) FROM documents) AND word_id < 100000")
def vocab_top(spark, sf):
    tok = tokens(spark, sf)
    n_docs = T.load(spark, sf, "documents").count()
    return T.build_vocab(tok, 20).where(F.col("df") <= 0.5 * n_docs)


@query(f"WITH {TOK} SELECT doc_id, count(*)::BIGINT AS n_words, sum(c)::BIGINT AS n_tokens, string_agg(word_id || ':' || c, ' ' ORDER BY word_id) AS bag FROM (SELECT doc_id, word_id, count(*) AS c FROM tok JOIN voc USING (word) GROUP BY ALL) GROUP BY doc_id")
def doc_bags(spark, sf):
    bag = T.to_evidence(corpus(spark, sf)[0], "unique")
    pairs = F.transform(F.arrays_zip("words", "counts"), lambda p: F.concat_ws(":", p["words"].cast("string"), p["counts"].cast("string")))
    return bag.select("doc_id", F.size("words").cast("long").alias("n_words"), F.aggregate("counts", F.lit(0).cast("long"), lambda a, x: a + x).alias("n_tokens"), F.array_join(pairs, " ").alias("bag"))


@query(f"WITH {Z0} SELECT doc_id, pos::INTEGER AS pos, word_id::INTEGER AS word_id, z FROM t0")
def lda_init(spark, sf):
    return lda.init_topics(corpus(spark, sf)[0], K, SEED).select("doc_id", "pos", "word_id", "z")


@query(f"WITH {Z0} SELECT word_id::INTEGER AS word_id, z AS topic, count(*)::BIGINT AS n FROM t0 GROUP BY ALL")
def lda_nwk(spark, sf):
    return lda.count_word_topic(start(spark, sf)[0])


@query(f"WITH {Z0} SELECT doc_id, z AS topic, count(*)::BIGINT AS n FROM t0 GROUP BY ALL")
def lda_ndk(spark, sf):
    return lda.count_doc_topic(start(spark, sf)[0])


@query(f"WITH {Z0} SELECT z AS topic, count(*)::BIGINT AS n FROM t0 GROUP BY ALL")
def lda_nk(spark, sf):
    return lda.count_topic(start(spark, sf)[0])


@query(f"WITH {Z0}{sweep_sql('t0', 't1', 1)} SELECT doc_id, pos::INTEGER AS pos, max(q) FILTER (k = 0) AS q0, max(q) FILTER (k = 1) AS q1, max(q) FILTER (k = 2) AS q2, max(q) FILTER (k = 3) AS q3 FROM q_t1 GROUP BY ALL")
def lda_weights_sample(spark, sf):
    """Integer weights of the conditional for every token."""
    z, vocab = start(spark, sf)
    return lda.topic_weights(z, K, v_size(vocab)).select("doc_id", "pos", "q0", "q1", "q2", "q3")


@query(f"WITH {Z0}{sweep_sql('t0', 't1', 1)} SELECT doc_id, pos::INTEGER AS pos, word_id::INTEGER AS word_id, z FROM t1")
def lda_sweep_1(spark, sf):
    z, vocab = start(spark, sf)
    return lda.sweep_frozen(z, K, v_size(vocab), 1, SEED).select("doc_id", "pos", "word_id", "z")


@query(f"WITH {Z0}{sweep_sql('t0', 't1', 1)}{sweep_sql('t1', 't2', 2)} SELECT doc_id, pos::INTEGER AS pos, word_id::INTEGER AS word_id, z FROM t2")
def lda_sweep_2(spark, sf):
    z, vocab = start(spark, sf)
    v = v_size(vocab)
    first = lda.sweep_frozen(z, K, v, 1, SEED).persist()
    return lda.sweep_frozen(first, K, v, 2, SEED).select("doc_id", "pos", "word_id", "z")


@query(f"WITH {Z0}{sweep_sql('t0', 't1', 1)} SELECT word_id::INTEGER AS word_id, z AS topic, count(*)::BIGINT AS n FROM t1 GROUP BY ALL")
def lda_sweep_arrays(spark, sf):
    z, vocab = start(spark, sf)
    totals = {r["topic"]: r["n"] for r in lda.count_topic(z).collect()}  # one row for each topic
    rows = lda.word_rows(lda.count_word_topic(z), K)
    return lda.count_word_topic(lda.sweep_frozen_arrays(z, K, rows, [totals.get(t, 0) for t in range(K)], v_size(vocab), 1, SEED))


@query(f"WITH {Z0}{sweep_sql('t0', 't1', 1)}, d AS (SELECT doc_id, count(*) AS total FROM t1 GROUP BY 1), n AS (SELECT doc_id, z AS topic, count(*) AS n FROM t1 GROUP BY ALL) SELECT d.doc_id, k::INTEGER AS topic, round((coalesce(n.n, 0) + 1e-1) / (total + 4 * 1e-1), 6) AS p FROM d CROSS JOIN range(0, 4) r(k) LEFT JOIN n ON n.doc_id = d.doc_id AND n.topic = k")
def lda_theta(spark, sf):
    z, vocab = start(spark, sf)
    ndk = lda.count_doc_topic(lda.sweep_frozen(z, K, v_size(vocab), 1, SEED))
    return lda.theta(ndk, K).select("doc_id", "topic", F.round("p", 6).alias("p"))


@query(f"WITH {Z0}{sweep_sql('t0', 't1', 1)}, n AS (SELECT z AS topic, word_id, count(*) AS n FROM t1 GROUP BY ALL), s AS (SELECT z AS topic, count(*) AS total FROM t1 GROUP BY 1) SELECT topic, word_id::INTEGER AS word_id, round((n + 1e-2) / (total + (SELECT count(*) FROM voc)::DOUBLE * 1e-2), 9) AS p FROM n JOIN s USING (topic)")
def lda_phi(spark, sf):
    z, vocab = start(spark, sf)
    v = v_size(vocab)
    new = lda.sweep_frozen(z, K, v, 1, SEED).persist()
    return lda.phi(lda.count_word_topic(new), lda.count_topic(new), v).select("topic", "word_id", F.round("p", 9).alias("p"))


TOP = f"WITH {Z0}{sweep_sql('t0', 't1', 1)}, n AS (SELECT z AS topic, word_id, count(*) AS n FROM t1 GROUP BY ALL), r AS (SELECT *, row_number() OVER (PARTITION BY topic ORDER BY n DESC, word_id) AS rank FROM n) SELECT topic, rank::INTEGER AS rank, word, r.n::BIGINT AS n FROM r JOIN voc USING (word_id) WHERE rank <= 10"


@query(TOP)
def lda_top_words(spark, sf):
    z, vocab = start(spark, sf)
    return lda.top_words(lda.count_word_topic(lda.sweep_frozen(z, K, v_size(vocab), 1, SEED)), vocab)


FOLD = Z0 + sweep_sql("t0", "t1", 1) + rf""",
b0 AS (SELECT doc_id, pos, word_id, floor({U.format(seed=SEED, epoch=0)} * 4)::INTEGER AS z FROM
  (SELECT item_id AS doc_id, unnest(range(0, len(ws))) AS pos, unnest(ws) AS word FROM (SELECT item_id, regexp_extract_all(lower(text), '\p{{L}}+') AS ws FROM benchmark)) JOIN voc USING (word))""" + sweep_sql("b0", "b1", 11, "t1")


@query(f"WITH {FOLD} SELECT doc_id AS item_id, z AS topic, count(*)::BIGINT AS n FROM b1 GROUP BY ALL")
def lda_foldin_benchmark(spark, sf):
    """Unseen texts against frozen word-topic counts; only their own document counts move."""
    z, vocab = start(spark, sf)
    v = v_size(vocab)
    model = lda.sweep_frozen(z, K, v, 1, SEED).persist()
    unseen = T.tokenise(T.load(spark, sf, "benchmark"), doc="item_id")
    b = lda.init_topics(T.to_ids(unseen, vocab), K, SEED).persist()
    new = lda.sweep_frozen(b, K, v, 11, SEED, counts_from=model)
    return new.groupBy(F.col("doc_id").alias("item_id"), F.col("z").alias("topic")).agg(F.count(F.lit(1)).alias("n"))


@query(f"""WITH {Z0}{sweep_sql('t0', 't1', 1)}, e AS (SELECT 0 AS epoch, * FROM t0 UNION ALL SELECT 1, * FROM t1),
v AS (SELECT count(*)::DOUBLE AS v FROM voc),
kw AS (SELECT epoch, sum(lgamma(n + 1e-2) - lgamma(1e-2)) AS x FROM (SELECT epoch, word_id, z, count(*) AS n FROM e GROUP BY ALL) GROUP BY epoch),
kk AS (SELECT epoch, sum(lgamma(v * 1e-2) - lgamma(n + v * 1e-2)) AS x FROM (SELECT epoch, z, count(*) AS n FROM e GROUP BY ALL), v GROUP BY epoch),
dk AS (SELECT epoch, sum(lgamma(n + 1e-1) - lgamma(1e-1)) AS x FROM (SELECT epoch, doc_id, z, count(*) AS n FROM e GROUP BY ALL) GROUP BY epoch),
dd AS (SELECT epoch, sum(lgamma(4e-1) - lgamma(n + 4e-1)) AS x FROM (SELECT epoch, doc_id, count(*) AS n FROM e GROUP BY ALL) GROUP BY epoch)
SELECT epoch::INTEGER AS epoch, round(kw.x + kk.x + dk.x + dd.x, 3) AS log_lik FROM kw JOIN kk USING (epoch) JOIN dk USING (epoch) JOIN dd USING (epoch)""")
def lda_loglik(spark, sf):
    z, vocab = start(spark, sf)
    v = v_size(vocab)
    parts = None
    for epoch, t in enumerate((z, lda.sweep_frozen(z, K, v, 1, SEED).persist())):
        row = metrics.topic_log_lik(lda.count_word_topic(t), lda.count_doc_topic(t), v, K).select(F.lit(epoch).alias("epoch"), F.round("log_lik", 3).alias("log_lik"))
        parts = row if parts is None else parts.unionByName(row)
    return parts


@query(f"""WITH {Z0}{sweep_sql('t0', 't1', 1)}, d AS (SELECT doc_id, z AS k, count(*) AS n FROM t1 GROUP BY ALL), dn AS (SELECT doc_id, count(*) AS n FROM t1 GROUP BY 1),
w AS (SELECT word_id, z AS k, count(*) AS n FROM t1 GROUP BY ALL), s AS (SELECT z AS k, count(*) AS n FROM t1 GROUP BY 1),
p AS (SELECT b.doc_id, b.word_id, b.c, sum((coalesce(d.n, 0) + 1e-1) / (dn.n + 4e-1) * (coalesce(w.n, 0) + 1e-2) / (s.n + (SELECT count(*) FROM voc) * 1e-2)) AS p
  FROM (SELECT doc_id, word_id, count(*) AS c FROM t1 GROUP BY ALL) b JOIN dn USING (doc_id) CROSS JOIN s LEFT JOIN d ON d.doc_id = b.doc_id AND d.k = s.k LEFT JOIN w ON w.word_id = b.word_id AND w.k = s.k GROUP BY ALL)
SELECT sum(c)::BIGINT AS n_tokens, round(exp(-sum(c * ln(p)) / sum(c)), 4) AS perplexity FROM p""")
def lda_perplexity(spark, sf):
    z, vocab = start(spark, sf)
    v = v_size(vocab)
    t = lda.sweep_frozen(z, K, v, 1, SEED).persist()
    return metrics.perplexity(t, K, v)


@query(f"""WITH {Z0}{sweep_sql('t0', 't1', 1)}, c AS (SELECT lang, z, count(*)::DOUBLE AS n FROM t1 JOIN documents USING (doc_id) GROUP BY ALL), a AS (SELECT lang, sum(n) AS n FROM c GROUP BY 1), b AS (SELECT z, sum(n) AS n FROM c GROUP BY 1), t AS (SELECT sum(n) AS n FROM c)
SELECT round(sum(c.n / t.n * ln(c.n * t.n / (a.n * b.n))) / sqrt((SELECT -sum(n / (SELECT n FROM t) * ln(n / (SELECT n FROM t))) FROM a) * (SELECT -sum(n / (SELECT n FROM t) * ln(n / (SELECT n FROM t))) FROM b)), 6) AS nmi,
 round((SELECT sum(m) FROM (SELECT max(n) AS m FROM c GROUP BY z)) / max(t.n), 6) AS purity FROM c JOIN a USING (lang) JOIN b USING (z) CROSS JOIN t""")
def nmi_lang(spark, sf):
    z, vocab = start(spark, sf)
    t = lda.sweep_frozen(z, K, v_size(vocab), 1, SEED)
    pairs = t.join(T.load(spark, sf, "documents").select("doc_id", "lang"), "doc_id").select(F.col("z").alias("found"), F.col("lang").alias("truth"))
    return metrics.nmi(pairs)


@query(rf"""WITH {TOK}, b AS (SELECT DISTINCT unnest(regexp_extract_all(lower(text), '\p{{L}}+')) AS word FROM benchmark), new AS (SELECT word FROM b ANTI JOIN voc USING (word))
SELECT word, (row_number() OVER (ORDER BY word) - 1 + (SELECT count(*) FROM voc))::INTEGER AS word_id FROM new""")
def vocab_extend(spark, sf):
    """Ids for new words after the last known one."""
    _, vocab = corpus(spark, sf)
    unseen = T.tokenise(T.load(spark, sf, "benchmark"), doc="item_id").select("word").distinct().join(vocab, "word", "left_anti")
    known = v_size(vocab)
    ranked = T.rank_words(unseen.withColumn("n", F.lit(1)))
    return ranked.select("word", (F.col("word_id") + known).alias("word_id"))


@query()
def lda_alpha_step(spark, sf):
    z, _ = start(spark, sf)
    return lda.alpha_step(lda.count_doc_topic(z), K, [0.1] * K)


@query()
def lda_replica_delta(spark, sf):
    """Differences of one replica sweep over eight buckets."""
    cut = materialiser(spark)
    docs = T.load(spark, sf, "documents").select("doc_id", "text")
    vocab = T.number_words(T.tokenise(docs), 20, cut)
    local = cut(lda.local_from_texts(docs, vocab, K, 8, SEED))
    counts = cut(lda.long_counts(local))
    swept = lda.sweep_replica(local, lda.word_rows(counts, K), counts.groupBy("topic").agg(F.sum("n").alias("n")), K, v_size(vocab), 1, SEED, texts=False)
    return swept.where("kind = 1").groupBy("word_id", "topic").agg(F.sum("delta").alias("delta"), F.count_distinct("bucket").alias("senders"))


@query()
def lda_sequential(spark, sf):
    """One sweep without staleness over the baskets of the first customers' lines: one bucket."""
    z = lda.init_topics(T.baskets(T.load(spark, sf, "lineitem"), T.load(spark, sf, "orders")).select("doc_id", F.col("word_id").cast("int").alias("pos"), F.col("word_id").cast("int").alias("word_id")), K, SEED).persist()
    counts = lda.count_word_topic(z)
    swept = lda.sweep_replica(lda.to_local(z, 1), lda.word_rows(counts, K), lda.count_topic(z), K, T.load(spark, sf, "part").count(), 1, SEED)
    return swept.where("kind = 0").select("doc_id", F.explode("z").alias("topic")).groupBy("doc_id", "topic").agg(F.count(F.lit(1)).alias("n"))
