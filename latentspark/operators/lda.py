"""Topic model: collapsed sampling with shared topic-word counts.

Three ways to sweep:

* ``sweep_frozen``: every token is drawn against the counts at the start of the epoch less its own
  contribution.  A relational plan with generated code; independent of partitioning.
* ``sweep_replica``: each bucket of documents keeps a live copy of the counts of the words that it
  holds, updates it at once and sends only differences, merged by key (the delta protocol).
* ``sweep_sequential``: one bucket, which is the sampler without staleness.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window as W, functions as F

from latentspark.functions.rng import fast_uniform, pick, pick_array, scaled, uniform, uniform_of_positions
from latentspark.sources.tables import WORD, to_ids, tokenise, words_of

ALPHA, BETA = 0.1, 0.01


def init_topics(ids: DataFrame, k: int, seed: int = 7) -> DataFrame:
    """(doc_id, pos, word_id, z): topics drawn evenly."""
    return ids.withColumn("z", F.floor(uniform(seed, 0, "doc_id", "pos") * k).cast("int"))


def count_word_topic(z: DataFrame) -> DataFrame:
    return z.groupBy("word_id", F.col("z").alias("topic")).agg(F.count(F.lit(1)).alias("n"))


def count_doc_topic(z: DataFrame) -> DataFrame:
    return z.groupBy("doc_id", F.col("z").alias("topic")).agg(F.count(F.lit(1)).alias("n"))


def count_topic(z: DataFrame) -> DataFrame:
    return z.groupBy(F.col("z").alias("topic")).agg(F.count(F.lit(1)).alias("n"))


def _wide(z: DataFrame, key: str | None, k: int, prefix: str) -> DataFrame:
    """One row for each key (or one row) with a count column for each topic; map-side combined.  A column n holds counts of rows that stand for many tokens."""
    one = F.col("n") if "n" in z.columns else F.lit(1)
    return (z.groupBy(key) if key else z.groupBy()).agg(*[F.sum(F.when(F.col("z") == t, one).otherwise(0)).alias(f"{prefix}{t}") for t in range(k)])


def topic_weights(z: DataFrame, k: int, vocab_size, alpha: float | list[float] = ALPHA, beta: float = BETA, counts_from: DataFrame | None = None) -> DataFrame:
    """Tokens with integer weights q0..q(k-1): the collapsed conditional with the token's own count taken off."""
    source = z if counts_from is None else counts_from
    words, docs = _wide(source, "word_id", k, "w"), _wide(z, "doc_id", k, "d")
    totals = _wide(source, None, k, "t")
    joined = z.join(words, "word_id", "left" if counts_from is not None else "inner").join(docs, "doc_id").join(F.broadcast(totals))  # totals is one row
    size = F.lit(float(vocab_size)) if not hasattr(vocab_size, "cast") else vocab_size
    q = []
    prior = [alpha] * k if isinstance(alpha, float) else alpha
    for t in range(k):
        own = F.when(F.col("z") == t, 1).otherwise(0) if counts_from is None else F.lit(0)
        own_doc = F.when(F.col("z") == t, 1).otherwise(0)
        word = F.coalesce(F.col(f"w{t}"), F.lit(0))
        q.append(scaled((F.col(f"d{t}") - own_doc + F.lit(prior[t])) * (word - own + F.lit(beta)) / (F.col(f"t{t}") - own + size * F.lit(beta))).alias(f"q{t}"))
    return joined.select(*z.columns, *q)


def sweep_frozen(z: DataFrame, k: int, vocab_size, epoch: int, seed: int = 7, alpha: float | list[float] = ALPHA, beta: float = BETA, counts_from: DataFrame | None = None, exact: bool = True) -> DataFrame:
    """New topics for all tokens, each drawn from frozen counts."""
    q = topic_weights(z, k, vocab_size, alpha, beta, counts_from)
    u = (uniform if exact else fast_uniform)(seed, epoch, "doc_id", "pos")
    return q.select(*[c for c in z.columns if c != "z"], pick([F.col(f"q{t}") for t in range(k)], u).alias("z"))


def sweep_frozen_arrays(evidence: DataFrame, k: int, word_rows: DataFrame, totals: list[int], vocab_size: int, epoch: int, seed: int = 7, alpha: float = ALPHA, beta: float = BETA) -> DataFrame:
    """The same draw for mid-sized k with arrays: tokens (doc_id, pos, word_id, z), word_rows (word_id, n ARRAY)."""
    docs = evidence.groupBy("doc_id").agg(F.collect_list("z").alias("zs"))
    dk = docs.select("doc_id", F.transform(F.sequence(F.lit(0), F.lit(k - 1)), lambda t: F.size(F.filter("zs", lambda x: x == t))).alias("dk"))
    t = evidence.join(word_rows, "word_id").join(dk, "doc_id")
    nk = F.array(*[F.lit(int(x)) for x in totals])
    own = lambda i: F.when(i == F.col("z"), 1).otherwise(0)
    weights = F.transform(
        F.sequence(F.lit(0), F.lit(k - 1)),
        lambda i: scaled((F.get("dk", i) - own(i) + F.lit(alpha)) * (F.get("n", i) - own(i) + F.lit(beta)) / (F.get(nk, i) - own(i) + F.lit(vocab_size) * F.lit(beta))),
    )
    return t.select("doc_id", "pos", "word_id", pick_array(weights, uniform(seed, epoch, "doc_id", "pos")).alias("z"))


# --- replica sweep --------------------------------------------------------------------------------


def _sample_doc(words: np.ndarray, z: np.ndarray, rows: np.ndarray, totals: np.ndarray, u: np.ndarray, alpha: np.ndarray, beta: float, vbeta: float) -> None:
    """One document in place, immediate updates."""
    k = len(totals)
    own = np.bincount(z, minlength=k).astype(float)
    for i in range(len(words)):
        w, old = words[i], z[i]
        own[old] -= 1
        rows[w, old] -= 1
        totals[old] -= 1
        p = np.cumsum((own + alpha) * (rows[w] + beta) / (totals + vbeta))
        new = min(int(np.searchsorted(p, u[i] * p[-1], "right")), k - 1)
        z[i] = new
        own[new] += 1
        rows[w, new] += 1
        totals[new] += 1


def _sample_doc_sparse(words, z, rows, totals, u, alpha, beta, vbeta) -> None:
    """The same conditional in three buckets, so that most draws touch only topics that the word or document has."""
    k = len(totals)
    own = np.bincount(z, minlength=k).astype(float)
    for i in range(len(words)):
        w, old = words[i], z[i]
        own[old] -= 1
        rows[w, old] -= 1
        totals[old] -= 1
        denominator = totals + vbeta
        has_word = np.flatnonzero(rows[w])
        word_part = (own[has_word] + alpha[has_word]) * rows[w, has_word] / denominator[has_word]
        has_doc = np.flatnonzero(own)
        doc_part = own[has_doc] * beta / denominator[has_doc]
        rest = alpha * beta / denominator
        sums = word_part.sum(), doc_part.sum(), rest.sum()
        x = u[i] * sum(sums)
        if x < sums[0]:
            new = has_word[min(np.searchsorted(np.cumsum(word_part), x, "right"), len(has_word) - 1)]
        elif x < sums[0] + sums[1]:
            new = has_doc[min(np.searchsorted(np.cumsum(doc_part), x - sums[0], "right"), len(has_doc) - 1)]
        else:
            new = min(int(np.searchsorted(np.cumsum(rest), x - sums[0] - sums[1], "right")), k - 1)
        z[i] = new
        own[new] += 1
        rows[w, new] += 1
        totals[new] += 1


def _site_uniform(seed: int, epoch: int, doc: int, n: int) -> np.ndarray:
    """Counter-based draws of one document: the stream is a function of seed, epoch and document only."""
    return np.random.Generator(np.random.Philox(key=[seed * 1_000_003 + epoch, doc])).random(n)


def _site_uniforms(seed: int, epoch: int, docs: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """``_site_uniform`` of document after document, from one generator that gets each document's key."""
    bits = np.random.Philox(key=[0, 0])
    start, draw, out, at = bits.state, np.random.Generator(bits), np.empty(int(sizes.sum())), 0
    for d, n in zip(docs.tolist(), sizes.tolist(), strict=True):
        start["state"]["key"][:] = seed * 1_000_003 + epoch, d & (1 << 64) - 1
        bits.state = start
        draw.random(out=out[at : at + n])
        at += n
    return out


LANES, ZERO = 4, 1 << 15  # counts of four topics in one 64-bit word, each about ZERO
SLICE = 1 << 17  # tokens or model rows at once
BLOCK = 8192  # at most ZERO - 1, so that no lane overflows


MIDDLE = np.uint64(sum(ZERO << 16 * i for i in range(LANES)))


def _lanes(k: int) -> np.ndarray:
    """(k, numbers): what one token of a topic adds to the packed counts."""
    out = np.zeros((k, -(-k // LANES)), np.uint64)
    for t in range(k):
        out[t, t // LANES] = 1 << 16 * (t % LANES)
    return out


def _sample_block(words, z, rows, totals, own, doc, first, u, alpha, beta, vbeta, unit, tables) -> np.ndarray:
    """New topics of some tokens in a row, equal to ``_sample_doc`` over them token by token.

    All tokens are drawn at once from the counts that the last guess leaves before each of them, until a pass repeats its
    guess.  A token whose predecessors are right is right, so only the plain loop's result repeats.  Passes use single
    precision; a draw that lies within its error of a border between topics is drawn again as the plain loop does.
    ``first``: where the token's document begins in the block; ``own``: counts of each document, ``doc``: the token's row there;
    ``tables``: three arrays to work in, and matrices of the prior of documents and of ones below the diagonal.
    """
    k, n = len(totals), len(words)
    key = np.sort((words.astype(np.int64) << 16) | np.arange(n))
    order, sorted_words = key & 0xFFFF, key >> 16
    place = np.empty(n, np.int64)
    place[order] = np.arange(n)
    head = np.maximum.accumulate(np.where(np.diff(sorted_words, prepend=-1) != 0, np.arange(n), 0))
    single, width = np.float32, unit.shape[1] * LANES
    have = np.zeros((3, n, width), single)  # places above k stay empty
    for table, counts in zip(have, (rows[words], own[doc], totals), strict=True):
        table[:, :k] = counts
    gone, u32, slack = unit.take(z, 0), u.astype(single), single((k + 16) * 2.0**-22)  # each weight and sum errs by a few units of 2 ** -24
    prior, below, few = tables[3][:n], tables[4], np.uint8 if k < 256 else np.int64
    x, p, y = (table[:n] for table in tables[:3])

    def sums(d):
        out = np.empty_like(d)
        for i in range(d.shape[1]):
            np.cumsum(d[:, i], dtype=np.uint64, out=out[:, i])
        out -= d
        return out

    def before(guess):
        """Packed changes of the counts by the tokens before each one and by taking itself out: of its word, its document and of all."""
        if guess is z:
            return [(MIDDLE - gone) ^ MIDDLE] * 3
        d = unit.take(guess, 0)
        d -= gone
        run, every = sums(d.take(order, 0)), sums(d)
        run -= run.take(head, 0)
        out = [run.take(place, 0), every - every.take(first, 0), every]
        for packed in out:
            packed -= gone
            packed += MIDDLE  # every lane counts from there, so that none borrows,
            packed ^= MIDDLE  # and is a signed number of its own after that
        return out

    def drawn(at, changes):
        """The plain loop's draws of a few tokens."""
        w, d, t = (c[at].view(np.int16)[:, :k].astype(float) for c in changes)
        p = np.cumsum((own[doc[at]] + d + alpha) * (rows[words[at]] + w + beta) / (totals + t + vbeta), 1)
        return (p[:, : k - 1] <= (u[at] * p[:, -1])[:, None]).sum(1)

    guess = z
    while True:
        changes = before(guess)
        for table, packed, base, add in zip((x, p, y), changes, have, (single(beta), prior, single(vbeta)), strict=True):
            np.add(packed.view(np.int16), base, out=table, dtype=single)  # whole numbers first, so that nothing is lost where they cancel
            table += add
        p *= x
        p /= y
        run = below @ p.T
        cut, near = u32 * run[k - 1], slack * run[k - 1]
        low, high = (np.add.reduce((run[: k - 1] <= c).view(np.uint8), 0, dtype=few) for c in (cut - near, cut + near))
        new = low.astype(np.int64)
        at = np.flatnonzero(low != high)
        if len(at):
            new[at] = drawn(at, changes)
        if np.array_equal(new, guess):
            return new
        guess = new


def _sample_docs(words: np.ndarray, z: np.ndarray, ends: np.ndarray, rows: np.ndarray, totals: np.ndarray, u: np.ndarray, alpha: np.ndarray, beta: float, vbeta: float) -> None:
    """Documents one after another in place, immediate updates, a block of tokens at a time; ``ends``: where each document ends."""
    k, unit = len(totals), _lanes(len(totals))
    sizes = np.diff(ends, prepend=0)
    doc, begin = np.repeat(np.arange(len(ends)), sizes), np.repeat(ends - sizes, sizes)
    own = np.bincount(doc * k + z, minlength=len(ends) * k).reshape(-1, k).astype(float)
    step = max(256, min(BLOCK, (1 << 16) // k))
    width = unit.shape[1] * LANES
    tables = [*np.empty((3, step, width), np.float32), np.zeros((step, width), np.float32), np.tri(k, width, dtype=np.float32)]
    tables[3][:, :k] = alpha
    for s in range(0, len(words), step):
        e = min(s + step, len(words))
        w, old, d = words[s:e], z[s:e].copy(), doc[s:e]
        new = _sample_block(w, old, rows, totals, own, d, np.maximum(begin[s:e] - s, 0), u[s:e], alpha, beta, vbeta, unit, tables)
        z[s:e] = new
        moved = np.flatnonzero(new != old)
        for table, keys in ((rows, w), (own, d)):
            cells, keys = table.reshape(-1), keys[moved] * k
            np.add.at(cells, keys + new[moved], 1.0)
            np.subtract.at(cells, keys + old[moved], 1.0)
        totals += np.bincount(new, minlength=k) - np.bincount(old, minlength=k)


class _Replica:
    """One bucket's live counts: built from its model rows, changed by its documents, read as differences at the end."""

    def __init__(self, k: int, totals: list[int], model: list[pa.RecordBatch]):
        ids = np.concatenate([m.column("word_id").to_numpy() for m in model]) if model else np.empty(0, np.int32)
        order = np.argsort(ids)
        self.ids, self.totals = ids[order], np.array(totals, float)
        table = lambda c: np.concatenate([_flat(m.column(c))[1] for m in model]).reshape(-1, k)[order]
        self.rows = table("n").astype(float) if model else np.zeros((0, k))
        if model and model[0].column("own").null_count == 0:
            own = table("own")
            self.rows += own
            self.totals += own.sum(0)
        self.before = self.rows.astype(np.min_scalar_type(int(self.rows.max(initial=0))))

    def deltas(self):
        """(words, topics, differences), some at a time."""
        if self.rows.size and (self.rows.min() < 0 or self.totals.min() < 0):
            raise ValueError("a bucket's counts do not hold its own tokens")
        for s in range(0, len(self.ids), SLICE):
            rows, before = self.rows[s : s + SLICE], self.before[s : s + SLICE]
            w, t = np.nonzero(rows != before)
            yield self.ids[s + w], t, rows[w, t] - before[w, t]


def _slices(ends: np.ndarray, size: int):
    """(from, to) of rows that hold about ``size`` tokens, one row at least."""
    i = 0
    while i < len(ends):
        j = max(i + 1, int(np.searchsorted(ends, (ends[i - 1] if i else 0) + size, "right")))
        yield i, j
        i = j


def _flat(column: pa.ListArray) -> tuple[np.ndarray, np.ndarray]:
    """Ends and values of the lists."""
    at = column.offsets.to_numpy()
    return at[1:] - at[0], column.values.to_numpy(zero_copy_only=False)[at[0] : at[-1]]


def needed_words(local: DataFrame) -> DataFrame:
    """(bucket, word_id): the words that each bucket holds."""
    return local.select("bucket", F.explode(F.array_distinct("words")).alias("word_id")).distinct()


def sweep_replica(local: DataFrame, word_topic: DataFrame, totals: DataFrame, k: int, vocab_size: int, epoch: int, seed: int = 7, alpha: float | list = ALPHA, beta: float = BETA, kernel: str = "dense", unsent: DataFrame | None = None, need: DataFrame | None = None, texts: bool = True) -> DataFrame:
    """(kind, bucket, doc_id, words, z, word_id, topic, delta): new local topics (kind 0) and merged-later differences (kind 1).

    ``local``: (bucket, doc_id, words ARRAY, z ARRAY); ``word_topic``: (word_id, n ARRAY).  Each bucket gets
    only the count rows of the words that it holds (``need``, where known), and adds its own ``unsent`` differences (bucket,
    word_id, topic, delta) of earlier sweeps, which only it knows of.  A task reads a bucket's count rows and then its documents in
    the order of doc_id, a batch at a time, so it holds the counts but never the bucket.  Without ``texts`` only differences return.
    """
    need = needed_words(local) if need is None else need
    none = F.array_repeat(F.lit(0).cast("long"), k)
    model = need.join(word_topic, "word_id", "left").select("bucket", "word_id", F.coalesce("n", none).alias("n"))
    if unsent is None:
        model = model.withColumn("own", F.lit(None).cast("array<long>"))
    else:
        mine = unsent.groupBy("bucket", "word_id").agg(F.array(*[F.coalesce(F.sum(F.when(F.col("topic") == t, F.col("delta"))), F.lit(0)) for t in range(k)]).alias("own"))
        model = model.join(mine, ["bucket", "word_id"], "left").withColumn("own", F.coalesce("own", none))
    held = {r["topic"]: r["n"] for r in totals.collect()}  # k rows
    total = [held.get(t, 0) for t in range(k)]
    a = np.full(k, alpha) if np.isscalar(alpha) else np.array(alpha, float)
    schema = "kind int, bucket int, doc_id long, words array<int>, z array<int>, word_id int, topic int, delta long"
    kinds = pa.schema([("kind", pa.int32()), ("bucket", pa.int32()), ("doc_id", pa.int64()), ("words", pa.list_(pa.int32())), ("z", pa.list_(pa.int32())), ("word_id", pa.int32()), ("topic", pa.int32()), ("delta", pa.int64())])

    def rows(kind: int, bucket: int, n: int, **columns) -> pa.RecordBatch:
        columns |= {"kind": np.full(n, kind), "bucket": np.full(n, bucket)}
        arrays = [columns[f.name] if isinstance(columns.get(f.name), pa.Array) else pa.array(columns[f.name]).cast(f.type, safe=False) if f.name in columns else pa.nulls(n, f.type) for f in kinds]
        return pa.RecordBatch.from_arrays(arrays, schema=kinds)

    def swept(docs: pa.RecordBatch, replica: _Replica) -> pa.RecordBatch | None:
        ends, words = _flat(docs.column("words"))
        z = _flat(docs.column("z"))[1].astype(np.int64)
        u = _site_uniforms(seed, epoch, docs.column("doc_id").to_numpy(), np.diff(ends, prepend=0))
        at = np.searchsorted(replica.ids, words)
        if kernel == "sparse":
            for lo, hi in zip([0, *ends[:-1]], ends, strict=True):
                _sample_doc_sparse(at[lo:hi], z[lo:hi], replica.rows, replica.totals, u[lo:hi], a, beta, vocab_size * beta)
        else:
            _sample_docs(at, z, ends, replica.rows, replica.totals, u, a, beta, vocab_size * beta)
        if not texts:
            return None
        lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], ends]).astype(np.int32)), pa.array(z.astype(np.int32)))
        return rows(0, docs.column("bucket")[0].as_py(), docs.num_rows, doc_id=docs.column("doc_id"), words=docs.column("words"), z=lists)

    def run(batches):
        bucket, model, replica = None, [], None
        for batch in batches:
            holder, docs = batch.column("bucket").to_numpy(), batch.column("kind").to_numpy()
            cuts = np.flatnonzero((np.diff(holder) != 0) | (np.diff(docs) != 0)) + 1
            for lo, hi in zip([0, *cuts], [*cuts, len(holder)], strict=True):
                if hi == lo:
                    continue
                if holder[lo] != bucket:
                    for w, t, delta in replica.deltas() if replica else ():
                        yield rows(1, bucket, len(t), word_id=w, topic=t, delta=delta)
                    bucket, model, replica = int(holder[lo]), [], None
                part = batch.slice(lo, hi - lo)
                if docs[lo] == 0:
                    model.append(part)
                    continue
                if replica is None:
                    replica, model = _Replica(k, total, model), []
                for i, j in _slices(_flat(part.column("words"))[0], SLICE):
                    out = swept(part.slice(i, j - i), replica)
                    if out is not None:
                        yield out
        for w, t, delta in replica.deltas() if replica else ():
            yield rows(1, bucket, len(t), word_id=w, topic=t, delta=delta)

    null = lambda kind: F.lit(None).cast(kind)
    model = model.select(F.col("bucket").cast("int").alias("bucket"), F.lit(0).alias("kind"), null("long").alias("doc_id"), null("array<int>").alias("words"), null("array<int>").alias("z"), F.col("word_id").cast("int").alias("word_id"), F.col("n").cast("array<long>").alias("n"), F.col("own").cast("array<long>").alias("own"))
    docs = local.select(F.col("bucket").cast("int").alias("bucket"), F.lit(1).alias("kind"), F.col("doc_id").cast("long").alias("doc_id"), F.col("words").cast("array<int>").alias("words"), F.col("z").cast("array<int>").alias("z"), null("int").alias("word_id"), null("array<long>").alias("n"), null("array<long>").alias("own"))
    parts = int(local.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = model.unionByName(docs).repartitionById(parts, "bucket").sortWithinPartitions("bucket", "kind", "doc_id")
    return dealt.mapInArrow(run, schema)


def word_rows(counts: DataFrame, k: int) -> DataFrame:
    """(word_id, n ARRAY) from long counts."""
    return counts.groupBy("word_id").agg(F.array(*[F.coalesce(F.sum(F.when(F.col("topic") == t, F.col("n"))), F.lit(0)) for t in range(k)]).alias("n"))


def long_counts(local: DataFrame) -> DataFrame:
    pairs = local.select(F.explode(F.arrays_zip("words", "z")).alias("p"))
    return pairs.groupBy(F.col("p.words").alias("word_id"), F.col("p.z").alias("topic")).agg(F.count(F.lit(1)).alias("n"))


def doc_counts(local: DataFrame) -> DataFrame:
    flat = local.select("doc_id", F.explode("z").alias("topic"))
    return flat.groupBy("doc_id", "topic").agg(F.count(F.lit(1)).alias("n"))


def apply_deltas(counts: DataFrame, swept: DataFrame) -> DataFrame:
    """Counts after all buckets' differences: one sum for each key, combined before the shuffle."""
    d = swept.where("kind = 1").select("word_id", "topic", F.col("delta").alias("n"))
    return counts.unionByName(d).groupBy("word_id", "topic").agg(F.sum("n").alias("n")).where("n <> 0")


def new_local(local: DataFrame, swept: DataFrame) -> DataFrame:
    fresh = swept.where("kind = 0").select("bucket", "doc_id", "words", "z")
    extra = [c for c in local.columns if c not in fresh.columns]
    return fresh.join(local.select("bucket", "doc_id", *extra), ["bucket", "doc_id"]) if extra else fresh


def to_local(z: DataFrame, buckets: int) -> DataFrame:
    """(bucket, doc_id, words, z) from token rows."""
    packed = F.array_sort(F.collect_list(F.struct("pos", "word_id", "z")))
    return z.groupBy("doc_id").agg(packed.alias("p")).select(F.pmod(F.xxhash64("doc_id"), F.lit(buckets)).cast("int").alias("bucket"), "doc_id", F.col("p.word_id").alias("words"), F.col("p.z").alias("z"))


VOCAB_BYTES = 128 << 20


def local_from_texts(docs: DataFrame, vocab: DataFrame, k: int, buckets: int, seed: int = 7, pattern: str = WORD, limit: int = VOCAB_BYTES, as_bytes: bool = False) -> DataFrame:
    """(bucket, doc_id, words, z) of (doc_id, text), equal to ``to_local`` of ``init_topics`` of ``to_ids`` of the tokens.

    Tokens stay in their document's row: tasks hold the vocabulary, which must be below ``limit`` bytes.  A larger one is joined to
    token rows, and so are documents in several rows of one doc_id, whose tokens must be brought together.
    ``as_bytes``: the arrays as the bytes of their numbers, of the types of ``paged``.
    """
    spark = docs.sparkSession
    known = vocab.select("word", F.col("word_id").cast("int").alias("word_id"))
    from latentspark.operators import paged

    small = paged.topic_type(k)

    def by_token(d):
        rows = to_local(init_topics(to_ids(tokenise(d, pattern), vocab), k, seed), buckets)
        return paged.as_bytes(rows, k) if as_bytes else rows

    if (known.agg(F.sum(F.octet_length("word") + 8)).first()[0] or 0) > limit:
        return by_token(docs)
    shared = spark.sparkContext.broadcast(known.toArrow().combine_chunks())  # below limit bytes
    several = docs.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n")).where("n > 1 OR doc_id IS NULL").select("doc_id")
    any_several = not several.isEmpty()

    def ids(batches):
        table = shared.value
        names, numbers = table.column("word").combine_chunks(), table.column("word_id").to_numpy()
        for batch in batches:
            ends = batch.column("words").offsets.to_numpy()[1:] - batch.column("words").offsets[0].as_py()
            for i, j in _slices(ends, 8 * SLICE):
                yield numbered(batch.slice(i, j - i), names, numbers)

    def numbered(batch, names, numbers):
        lists = batch.column("words")
        at = lists.offsets.to_numpy()
        coded = lists.values.slice(at[0], at[-1] - at[0]).dictionary_encode()
        place = np.full(len(coded.dictionary), -1, np.int64)
        for s in range(0, len(names), SLICE):  # a hash of all words at once would take several times their bytes
            found = pc.index_in(coded.dictionary, value_set=names.slice(s, SLICE)).fill_null(-1).to_numpy(zero_copy_only=False)
            place[found >= 0] = found[found >= 0] + s
        number = np.where(place < 0, -1, numbers[place] if len(numbers) else -1).astype(np.int32)
        word = number[coded.indices.to_numpy(zero_copy_only=False)]
        keep, at = word >= 0, at - at[0]
        sizes = np.diff(np.concatenate([[0], np.cumsum(keep)])[at])
        pos = (np.arange(len(word)) - np.repeat(at[:-1], np.diff(at)))[keep]
        z = np.floor(uniform_of_positions(seed, 0, batch.column("doc_id").to_numpy(), sizes, pos) * k).astype(np.int32)
        ends = np.concatenate([[0], np.cumsum(sizes)])
        if as_bytes:
            out = [batch.column("doc_id"), *[pa.array([x[lo:hi].tobytes() for lo, hi in zip(ends[:-1], ends[1:], strict=True)], pa.binary()) for x in (word[keep], z.astype(small))]]
        else:
            offsets = pa.array(ends.astype(np.int32))
            out = [batch.column("doc_id"), pa.ListArray.from_arrays(offsets, pa.array(word[keep])), pa.ListArray.from_arrays(offsets, pa.array(z))]
        return pa.RecordBatch.from_arrays(out, ["doc_id", "words", "z"]).filter(pa.array(sizes > 0))

    single = docs.join(several, "doc_id", "left_anti").where("doc_id IS NOT NULL AND text IS NOT NULL") if any_several else docs.where("text IS NOT NULL")
    out = single.select(F.col("doc_id").cast("long").alias("doc_id"), words_of("text", pattern).alias("words")).mapInArrow(ids, "doc_id long, words binary, z binary" if as_bytes else "doc_id long, words array<int>, z array<int>")
    out = out.select(F.pmod(F.xxhash64("doc_id"), F.lit(buckets)).cast("int").alias("bucket"), "doc_id", "words", "z")
    return out.unionByName(by_token(docs.join(several, docs["doc_id"].eqNullSafe(several["doc_id"]), "left_semi"))) if any_several else out


def fit(local: DataFrame, k: int, vocab_size: int, epochs: int, rounds_per_epoch: int = 1, cut=None, trace=None, seed: int = 7, alpha: float | list = ALPHA, beta: float = BETA, kernel: str = "dense", stop=None, tol: float | None = None, learn_alpha: bool = False):
    """Replica sweeps.  With R rounds in an epoch, a round sweeps one R-th of the documents and then synchronises.

    ``tol`` ends the run once the likelihood gains less (``stop_when``).  ``learn_alpha`` takes a fixed-point step of the
    document prior after every epoch; ``alpha`` must then be a list of k values, which is updated in place.
    R = 0 never synchronises until the end: every bucket goes on with its own differences and the counts of the start.
    Where ``cut`` can drop tables, those of an epoch go once the next one is complete, so ``trace`` must read them at once.
    """
    cut = cut or (lambda df: df.checkpoint())
    drop = getattr(cut, "drop", lambda *tables: None)
    counts = cut(long_counts(local))
    unsent = None
    step = 0
    levels: list[float] = []
    if learn_alpha and not isinstance(alpha, list):
        raise ValueError("alpha must be a list where it is learned")
    rounds = max(1, rounds_per_epoch)
    parts = [local.where(F.pmod(F.xxhash64("doc_id", F.lit("round")), F.lit(rounds)) == r) if rounds > 1 else local for r in range(rounds)]
    tables: list[DataFrame | None] = [None] * rounds  # what the parts are read from, once swept
    need = [cut(needed_words(p)) if epochs > 1 else None for p in parts]  # words stay where they are
    for epoch in range(1, epochs + 1):
        stale: list[DataFrame | None] = []
        for r in range(rounds):
            totals = counts.groupBy("topic").agg(F.sum("n").alias("n"))
            step += 1
            swept = cut(sweep_replica(parts[r], word_rows(counts, k), totals, k, vocab_size, step, seed, alpha, beta, kernel, unsent, need[r]))
            parts[r] = new_local(parts[r], swept)
            stale.append(tables[r])
            tables[r] = swept
            if rounds_per_epoch:
                stale.append(counts)
                counts = cut(apply_deltas(counts, swept))
            else:
                new = swept.where("kind = 1").select("bucket", "word_id", "topic", "delta")
                stale.append(unsent)
                unsent = cut((new if unsent is None else unsent.unionByName(new)).groupBy("bucket", "word_id", "topic").agg(F.sum("delta").alias("delta")).where("delta <> 0"))
        local = parts[0]
        for p in parts[1:]:
            local = local.unionByName(p)
        if not rounds_per_epoch and epoch == epochs:
            stale.append(counts)
            counts = cut(long_counts(local))
        drop(*stale)
        if trace is not None:
            trace(epoch, local, counts)
        if tol is not None or learn_alpha:
            ndk = doc_counts(local)
            if tol is not None:
                from latentspark.operators.metrics import topic_log_lik

                levels.append(topic_log_lik(long_counts(local), ndk, vocab_size, k, alpha, beta).first()[0])
                if stop_when(levels, tol):
                    break
            if learn_alpha:
                for r in alpha_step(ndk, k, alpha).collect():  # k rows at most
                    alpha[r["topic"]] = max(r["alpha"], 1e-6)
        if stop is not None and stop():
            break
    drop(unsent, *need)
    return local, counts


def stop_when(values: list[float], rel_tol: float = 1e-4, patience: int = 2) -> bool:
    """True once the last ``patience`` steps each gained less than the tolerance."""
    if len(values) <= patience:
        return False
    return all(b - a < rel_tol * abs(a) for a, b in zip(values[-patience - 1 : -1], values[-patience:], strict=True))


# --- results --------------------------------------------------------------------------------------


def theta(ndk: DataFrame, k: int, alpha: float = ALPHA) -> DataFrame:
    """(doc_id, topic, p) for all topics of every document."""
    total = ndk.groupBy("doc_id").agg(F.sum("n").alias("total")).withColumn("topic", F.explode(F.sequence(F.lit(0), F.lit(k - 1))))
    return total.join(ndk, ["doc_id", "topic"], "left").select("doc_id", "topic", ((F.coalesce("n", F.lit(0)) + F.lit(alpha)) / (F.col("total") + F.lit(k * alpha))).alias("p"))


def phi(nwk: DataFrame, nk: DataFrame, vocab_size, beta: float = BETA) -> DataFrame:
    """(topic, word_id, p) of the words seen in a topic."""
    t = F.broadcast(nk.withColumnRenamed("n", "total"))  # one row for each topic
    return nwk.join(t, "topic").select("topic", "word_id", ((F.col("n") + F.lit(beta)) / (F.col("total") + F.lit(float(vocab_size)) * F.lit(beta))).alias("p"))


def top_words(nwk: DataFrame, vocab: DataFrame, n: int = 10) -> DataFrame:
    by = W.partitionBy("topic").orderBy(F.desc("n"), F.asc("word_id"))
    top = nwk.withColumn("rank", F.row_number().over(by)).where(F.col("rank") <= n)
    return top.join(vocab.select("word_id", "word"), "word_id").select("topic", "rank", "word", "n")


def alpha_step(ndk: DataFrame, k: int, alpha: list[float]) -> DataFrame:
    """One fixed-point step for an asymmetric document prior: (topic, alpha)."""
    from latentspark.functions.special import digamma

    total = sum(alpha)
    docs = ndk.groupBy("doc_id").agg(F.sum("n").alias("d"))
    below = docs.agg(F.sum(digamma(F.col("d") + F.lit(total)) - digamma(F.lit(total))).alias("below"))
    a = F.element_at(F.array(*[F.lit(float(x)) for x in alpha]), F.col("topic") + 1)
    above = ndk.groupBy("topic").agg(F.sum(digamma(F.col("n") + F.element_at(F.array(*[F.lit(float(x)) for x in alpha]), F.col("topic") + 1)) - digamma(F.element_at(F.array(*[F.lit(float(x)) for x in alpha]), F.col("topic") + 1))).alias("above"))
    return above.join(F.broadcast(below)).select("topic", (a * F.col("above") / F.col("below")).alias("alpha"))


def to_pandas_theta(local: pd.DataFrame, k: int, alpha: float = ALPHA) -> np.ndarray:
    out = np.full((len(local), k), alpha)
    for i, z in enumerate(local["z"]):
        out[i] += np.bincount(np.asarray(z), minlength=k)
    return out / out.sum(1, keepdims=True)
