"""Near-duplicate classes by an n-gram Jaccard join with adaptive multi-match prefixes (operator 1).

Shingles are ordered by document frequency, rarest first, ties by hash; the frequencies of all shingles
in all documents come from the chunked counting service.  Two linked documents share a shingle among
the first n - ceil(t n) + 1 of each, and with l - 1 shingles more of each they share at least l.  A
document's l is chosen by estimated cost: more prefix rows and longer lists against fewer verifications.
No pair is verified on whole sets before min(l, l') shared prefix shingles of it have been counted.

Most shingles occur once.  They fill prefixes but join nothing, so only documents whose prefix reaches
a repeated shingle take part at all.  Documents with equal sets are one class, of which one member goes
on.  Classes that near copies form are found in two steps that lose no link between components:

1. every member of a list (documents with one prefix shingle) meets the list's smallest member, which is as many
   pairs as list entries; those that share enough of their prefixes are verified, and connected components are taken;
2. only lists that still span several components are searched for pairs across them: all pairs in
   lists of at most ``short`` members, counted over their lists, and in longer lists the members outside the
   largest component against all members, in blocks of bounded size, where a first matrix product counts shared
   prefix shingles and only rows and columns with a pair that has enough go on to a second one over whole sets.

Rules for odd input: null, empty and blank texts have no shingles and no links; a text with fewer words
than the n-gram is one shingle; rows that repeat a doc_id are one node; a row without doc_id has no
links and no component; very long texts are handled whole.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from . import counts as C, kernel as K
from .components import components

U = np.uint64


def shingles(data: np.ndarray, offs: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes of each row, sorted in it, and the row edges."""
    n = len(offs) - 1
    starts, ends, row = K.words(data, offs)
    h = K.Spans(K.LOWER[data]).hash(starts, ends)
    per = K.per_row(row, n)
    count = np.diff(per)
    at = np.flatnonzero(np.arange(len(h)) - per[row] + size <= count[row])
    out = np.full(len(at), U(size))
    for j in range(size):
        out = K.mix(out * U(0x9E3779B97F4A7C15) + h[at + j])
    rows = row[at]
    short = np.flatnonzero((count > 0) & (count < size))
    if len(short):
        whole = np.zeros(len(short), np.uint64) + count[short].astype(np.uint64)
        for j in range(size - 1):
            live = count[short] > j
            whole[live] = K.mix(whole[live] * U(0x9E3779B97F4A7C15) + h[per[short[live]] + j])
        out, rows = np.concatenate([out, whole]), np.concatenate([rows, short])
    o = np.argsort(out)
    o = o[np.argsort(rows[o], kind="stable")]
    out, rows = out[o], rows[o]
    new = np.ones(len(out), bool)
    new[1:] = (out[1:] != out[:-1]) | (rows[1:] != rows[:-1])
    return out[new], np.searchsorted(rows[new], np.arange(n + 1))


def counted(h: np.ndarray) -> np.ndarray:
    """What is counted of a shingle: its upper 48 bits.  They only set the order of shingles, so a shared value costs time, not links."""
    return h & ~U(0xFFFF)


def needed(n: int, percent: int) -> int:
    """Least overlap of a set of n with any set that it links to."""
    return -(-percent * n // 100)


def links(inter: np.ndarray, n: np.ndarray, m: np.ndarray, percent: int) -> np.ndarray:
    return 100 * inter >= percent * (n + m - inter)


def choose_matches(df: np.ndarray, room: int, n: int, most: int = 4, row_cost: int = 24) -> int:
    """The l of least estimated cost; df are the frequencies of the repeated shingles in order, room the prefix at l = 1."""
    best, least = 1, None
    for match in range(1, most + 1):
        if room + match - 1 > len(df):
            break
        scan = int(df[: room + match - 1].sum())
        cost = row_cost * (room + match - 1) + scan + n * scan / match**2
        if least is None or cost < least:
            best, least = match, cost
    return best


SETS = "doc_id long, n long, fp1 long, fp2 long, tokens binary, room int, prefix binary, matches int"


def shingle_sets(docs: DataFrame, size: int, percent: int, chunk_bytes: int) -> DataFrame:
    """One row for each document: size of its set and, where its prefix reaches a repeated shingle, the repeated shingles (sorted) and the prefix."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    chunks, plan, _ = C.chunked(rows, chunk_bytes)
    bits = plan.bits

    def ask(chunk: int, t: pa.Table) -> pa.Table:
        keys = [np.zeros(0, np.uint64)]
        known = np.array(t.column("doc_id").is_valid())
        for lo, data, offs in C.text_slices(t):
            h, edges = shingles(data, offs, size)
            keys.append(counted(h[np.repeat(known[lo : lo + len(edges) - 1], np.diff(edges))]))
        k = np.concatenate(keys)
        k.sort()
        head = np.flatnonzero(np.concatenate([[True], k[1:] != k[:-1]])) if len(k) else np.zeros(0, np.int64)
        return C.request(chunk, k[head], np.diff(np.append(head, len(k))), bits)

    replies = C.serve(C.ask(chunks, ask), plan, C.totals_only)
    kinds = [("doc_id", pa.int64()), ("n", pa.int64()), ("fp1", pa.int64()), ("fp2", pa.int64()), ("tokens", pa.binary()), ("room", pa.int32()), ("prefix", pa.binary()), ("matches", pa.int32())]

    def decide(chunk: pa.Table, replies: pa.Table) -> pa.Table:
        out: list[list] = [[] for _ in kinds]
        t = C.unpack(chunk.column("body")[0])
        ids = t.column("doc_id").to_pylist()
        parts = [(lo, *shingles(data, offs, size)) for lo, data, offs in C.text_slices(t)]
        known = np.array(t.column("doc_id").is_valid())
        k = np.concatenate([counted(h[np.repeat(known[lo : lo + len(e) - 1], np.diff(e))]) for lo, h, e in parts])
        k = np.unique(k)
        count = C.answered(replies, k, bits)
        for lo, h, edges in parts:
            c = counted(h)
            at = np.minimum(np.searchsorted(k, c), max(0, len(k) - 1))
            df = np.where(k[at] == c, count[at], 1) if len(k) else np.ones(len(h), np.int64)
            again = df > 1
            repeated = np.concatenate([[0], np.cumsum(again)])
            a, b = K.mix(h), K.mix(h ^ U(0x5851F42D4C957F2D))
            ca, cb = (np.concatenate([np.zeros(1, np.uint64), np.cumsum(x, dtype=np.uint64)]) for x in (a, b))
            fa, fb = ((c[edges[1:]] - c[edges[:-1]]).view(np.int64).tolist() for c in (ca, cb))
            for i in range(len(edges) - 1):
                lo_, hi = edges[i], edges[i + 1]
                n = int(hi - lo_)
                r = int(repeated[hi] - repeated[lo_])
                room = n - needed(n, percent) + 1 - (n - r)
                row = [ids[lo + i], n, None, None, None, None, None, None]
                if n and room > 0 and ids[lo + i] is not None:
                    keep = again[lo_:hi]
                    tokens, freq = h[lo_:hi][keep], df[lo_:hi][keep]
                    o = np.lexsort((tokens, freq))
                    match = choose_matches(freq[o], room, n)
                    row[2:] = [fa[i], fb[i], tokens.tobytes(), room, tokens[o[: room + match - 1]].tobytes(), match]
                for c, v in zip(out, row, strict=True):
                    c.append(v)
        return pa.table({n: pa.array(v, k) for (n, k), v in zip(kinds, out, strict=True)})

    return chunks.groupBy("chunk").cogroup(replies.groupBy("chunk")).applyInArrow(decide, SETS)


def _explode(batches):
    for b in batches:
        prefix = [np.frombuffer(x.as_py(), np.int64) for x in b.column(2)]
        n = np.array([len(p) for p in prefix])
        at = pa.array(np.repeat(np.arange(len(n)), n))
        yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([np.zeros(0, np.int64), *prefix])), b.column(0).take(at), b.column(1).take(at), b.column(3).take(at)], ["token", "id", "n", "l"])


def _shared(p: np.ndarray, q: np.ndarray) -> int:
    """How many of the ascending p stand in the ascending q."""
    if not len(q):
        return 0
    at = np.searchsorted(q, p)
    at[at == len(q)] = 0
    return int((q[at] == p).sum())


def _verify(percent: int):
    """Pairs (a, b, na, nb, ta, tb, pa, pb, need): those that share ``need`` prefix shingles and link on whole sets."""

    def run(batches):
        for b in batches:
            keep = []
            n, m, need = (b.column(i).to_numpy() for i in (2, 3, 8))
            u = lambda c, i: np.frombuffer(b.column(c)[i].as_py(), np.uint64)
            for i in range(b.num_rows):
                if _shared(np.sort(u(6, i)), np.sort(u(7, i))) >= need[i]:
                    inter = _shared(u(4, i), u(5, i))
                    if 100 * inter >= percent * (n[i] + m[i] - inter):
                        keep.append(i)
            at = pa.array(keep, pa.int64())
            yield pa.RecordBatch.from_arrays([b.column(0).take(at), b.column(1).take(at)], ["a", "b"])

    return run


def _dense(rows: list[np.ndarray]) -> np.ndarray:
    every = np.unique(np.concatenate(rows))
    out = np.zeros((len(rows), len(every)), np.float32)
    for i, r in enumerate(rows):
        out[i, np.searchsorted(every, r)] = 1
    return out


def _blocks(percent: int):
    """Members outside the largest component against a block of the list; one link for each member and component."""

    def run(t: pa.Table) -> pa.Table:
        left = t.column("side").to_numpy() == 0
        ids, comp, n, match = (t.column(c).to_numpy() for c in ("id", "comp", "n", "l"))
        a, b = np.flatnonzero(left), np.flatnonzero(~left)
        best: dict[tuple[int, int], int] = {}
        if len(a) and len(b):
            first = _dense([np.frombuffer(x.as_py(), np.uint64) for x in t.column("prefix")])
            enough = np.rint(first[a] @ first[b].T) >= np.minimum(match[a][:, None], match[b][None])
            small, large = np.minimum(n[a][:, None], n[b][None]), np.maximum(n[a][:, None], n[b][None])
            enough &= (comp[a][:, None] != comp[b][None]) & (100 * small >= percent * large)
            rows, cols = np.flatnonzero(enough.any(1)), np.flatnonzero(enough.any(0))
            if len(rows):
                a, b, enough = a[rows], b[cols], enough[np.ix_(rows, cols)]
                whole = _dense([np.frombuffer(t.column("tokens")[int(i)].as_py(), np.uint64) for i in np.concatenate([a, b])])
                inter = np.rint(whole[: len(a)] @ whole[len(a) :].T).astype(np.int64)
                x, y = np.nonzero(links(inter, n[a][:, None], n[b][None], percent) & enough)
                for i, j in zip(a[x], b[y], strict=True):
                    key = (int(ids[i]), int(comp[j]))
                    best[key] = min(best.get(key, 2**63 - 1), int(ids[j]))
        return pa.table({"a": pa.array([k[0] for k in best], pa.int64()), "b": pa.array(list(best.values()), pa.int64())})

    return run


def near_classes(docs: DataFrame, size: int = 5, percent: int = 75, short: int = 48, block: int = 256, chunk_bytes: int = 8 << 20) -> DataFrame:
    """(doc_id, n_shingles, component_id) of every row; other columns of ``docs`` are not read."""
    sets = K.materialise(shingle_sets(docs, size, percent, chunk_bytes))
    taking = sets.where("fp1 IS NOT NULL")
    # one member of every class of equal sets
    one = taking.groupBy("fp1", "fp2").agg(F.min("doc_id").alias("id"), F.min_by(F.struct("n", "tokens", "prefix", "matches"), "doc_id").alias("s"))
    one = K.materialise(one.select("fp1", "fp2", "id", "s.*"))
    body = one.select("id", "n", "tokens", "prefix", "matches")
    entry = K.materialise(one.select("id", "n", "prefix", "matches").mapInArrow(_explode, "token long, id long, n long, l int"))

    def verified(pairs: DataFrame) -> DataFrame:
        x, y = (body.select(F.col("id").alias(k), F.col("tokens").alias(f"t{k}"), F.col("n").alias(f"n{k}"), F.col("prefix").alias(f"p{k}"), F.col("matches").alias(f"l{k}")) for k in ("a", "b"))
        full = pairs.select("a", "b").join(x, "a").join(y, "b").select("a", "b", "na", "nb", "ta", "tb", "pa", "pb", F.least("la", "lb").alias("need"))
        return full.mapInArrow(_verify(percent), "a long, b long")

    fits = lambda n, m: F.least(n, m) * 100 >= F.greatest(n, m) * percent
    center = entry.groupBy("token").agg(F.min(F.struct("id", "n")).alias("c"), F.count(F.lit(1)).alias("members")).where("members > 1")
    star = entry.join(center, "token").where((F.col("id") != F.col("c.id")) & fits(F.col("n"), F.col("c.n"))).select(F.col("id").alias("a"), F.col("c.id").alias("b")).distinct()
    found = K.materialise(verified(star))
    label = components(found)

    placed = entry.join(label, "id", "left").select("token", "id", "n", "l", F.coalesce("component", "id").alias("comp"))
    by_comp = placed.groupBy("token", "comp").agg(F.count(F.lit(1)).alias("k"))
    lists = by_comp.groupBy("token").agg(F.sum("k").alias("members"), F.max(F.struct("k", "comp")).alias("top"), F.count(F.lit(1)).alias("comps")).where("comps > 1").select("token", "members", F.col("top.comp").alias("top"), (F.col("members") - F.col("top.k")).alias("outside"))
    open_ = K.materialise(placed.join(lists, "token"))
    x = open_.where(F.col("members") <= short)
    y = x.select("token", F.col("id").alias("b"), F.col("n").alias("nb"), F.col("l").alias("lb"), F.col("comp").alias("cb"))
    pairs = x.join(y, "token").where((F.col("id") < F.col("b")) & (F.col("comp") != F.col("cb")) & fits(F.col("n"), F.col("nb")))
    pairs = pairs.groupBy(F.col("id").alias("a"), "b").agg(F.count(F.lit(1)).alias("shared"), F.min(F.least("l", "lb")).alias("need")).where("shared >= need")
    more = verified(pairs)

    long_ = open_.where(F.col("members") > short)
    lefts, rights = F.ceil(F.col("outside") / block).cast("int"), F.ceil(F.col("members") / (2 * block)).cast("int")
    mine = lambda n: F.pmod(F.xxhash64("id"), n).cast("int")
    each = lambda n: F.explode(F.sequence(F.lit(0), n - 1))
    left = long_.where("comp <> top").select("token", "id", "comp", mine(lefts).alias("i"), each(rights).alias("j"), F.lit(0).alias("side"))
    right = long_.select("token", "id", "comp", each(lefts).alias("i"), mine(rights).alias("j"), F.lit(1).alias("side"))
    grouped = left.unionByName(right).join(body.withColumnRenamed("matches", "l"), "id")
    crossed = grouped.groupBy("token", "i", "j").applyInArrow(_blocks(percent), "a long, b long")
    extra = K.materialise(more.unionByName(crossed).distinct())
    if not extra.isEmpty():
        label = components(found.unionByName(extra))
    place = one.join(label, "id", "left").select("fp1", "fp2", F.coalesce("component", "id").alias("component_id"))
    alone = sets.where("fp1 IS NULL").select("doc_id", F.col("n").alias("n_shingles"), F.col("doc_id").alias("component_id"))
    return alone.unionByName(taking.join(place, ["fp1", "fp2"]).select("doc_id", F.col("n").alias("n_shingles"), "component_id"))
