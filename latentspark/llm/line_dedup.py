"""Line deduplication by probing a sharded minimal perfect hash (operator 2).

One pass hashes the lines of every text and counts, for each line key, the documents holding it and
the largest doc_id among them (aggregated inside each Arrow batch and again map-side before the only
shuffle, so a line found in a third of all documents is a few rows).  Keys at or over the threshold go
into shards by hash; each shard becomes a minimal perfect hash (levels of collision-free bit arrays
with ranks) that indexes three flat arrays: 64-bit fingerprint (a shorter one would drop lines that no other document
has, a few thousand in 10 ** 13), document count, keeper.  A second pass over the texts probes fingerprint, count and
keeper; no line is joined.

Shards travel to the executors in rounds of at most ``round_bytes``; with more than one round each
round emits the line numbers that it drops, and these are joined to the texts by document at the end.

Rules for odd input: a null or empty text is one empty line; a row without doc_id never is the keeper
and its lines do not count, but go where other documents hold them; rows that repeat a doc_id are one document: they
count once and, if it is the keeper, keep the line in all of them; lines repeated inside a document go together; other
columns pass through ``line_dedup`` untouched, but for n_lines, n_dropped and kept_sha256, which the result replaces.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from . import kernel as K

U = np.uint64
_SALT = U(0xA0761D6478BD642F)


def line_spans(data: np.ndarray, offs: np.ndarray):
    """Of every line: row, raw start, raw end, stripped start, stripped end."""
    cut = np.flatnonzero(data == 10)
    row_of_cut = np.searchsorted(offs[1:], cut, "right")
    n = len(offs) - 1
    starts = np.concatenate([offs[:-1], cut + 1])
    ends = np.concatenate([cut, offs[1:]])
    row_s = np.concatenate([np.arange(n), row_of_cut])
    row_e = np.concatenate([row_of_cut, np.arange(n)])
    a, b = np.lexsort((starts, row_s)), np.lexsort((ends, row_e))
    starts, ends, row = starts[a], ends[b], row_s[a]
    # the first byte at or after each position that is not white space, and the last before it
    solid = np.flatnonzero(~K.SPACE[data])
    i = np.searchsorted(solid, starts)
    j = np.searchsorted(solid, ends) - 1
    some = i <= j
    s, e = starts.copy(), starts.copy()
    s[some], e[some] = solid[i[some]], solid[j[some]] + 1
    return row, starts, ends, s, e


def line_keys(data: np.ndarray, offs: np.ndarray, min_chars: int):
    """Row, line number, raw span and hash pair of every line whose key has at least ``min_chars`` code points."""
    row, starts, ends, s, e = line_spans(data, offs)
    points = K.code_points(data, offs)
    long = points[e] - points[s] >= min_chars
    h = K.Spans(K.LOWER[data]).hash(s[long], e[long])
    return row, starts, ends, np.flatnonzero(long), h


def _count(min_chars: int):
    def run(batches):
        for b in batches:
            ids = b.column(0)
            known = np.array(ids.is_valid())
            doc = ids.fill_null(0).to_numpy(zero_copy_only=False)
            keys, docs, rows = [], [], []
            for lo, hi, data, offs in K.slices(b.column(1)):
                row, _, _, at, h = line_keys(data, offs, min_chars)
                r = row[at] + lo
                ok = known[r]
                keys.append(h[ok])
                docs.append(doc[r[ok]])
                rows.append(r[ok])
            if not keys or not sum(map(len, keys)):
                continue
            k, d, r = np.concatenate(keys), np.concatenate(docs), np.concatenate(rows)
            o = np.lexsort((r, k))
            k, d, r = k[o], d[o], r[o]
            first = np.ones(len(k), bool)
            first[1:] = (k[1:] != k[:-1]) | (r[1:] != r[:-1])
            k, d = k[first], d[first]
            head = np.flatnonzero(np.concatenate([[True], k[1:] != k[:-1]]))
            n = np.diff(np.append(head, len(k)))
            yield pa.record_batch([pa.array(k[head].view(np.int64)), pa.array(n), pa.array(np.maximum.reduceat(d, head))], ["key", "n_docs", "keeper"])

    return run


class PerfectHash:
    """Minimal perfect hash of distinct 64-bit keys: at each level a key sets one bit; keys alone on their bit stay, others go on."""

    def __init__(self, keys: np.ndarray, gamma: float = 2.0):
        self.bits, self.rank, self.first, self.m = [], [], [], []
        left, base = keys, 0
        while len(left):
            m = max(64, int(gamma * len(left)))
            at = self._slot(left, len(self.bits), m)
            self.m.append(m)
            alone = np.bincount(at, minlength=m) == 1
            self.bits.append(np.packbits(alone))
            self.rank.append(self._ranks(self.bits[-1]))
            self.first.append(base)
            base += int(alone.sum())
            left = left[~alone[at]]
        self.n = len(keys)

    @staticmethod
    def _slot(keys: np.ndarray, level: int, m: int) -> np.ndarray:
        return (K.mix(keys ^ U((level + 1) * int(_SALT) % 2**64)) % U(m)).astype(np.int64)

    @staticmethod
    def _ranks(packed: np.ndarray) -> np.ndarray:
        counts = np.unpackbits(packed).reshape(-1, 8).sum(1, dtype=np.int64)
        return np.concatenate([[0], np.cumsum(counts)])[:-1]

    def index(self, keys: np.ndarray) -> np.ndarray:
        """The place of each key in 0..n-1; a stranger gets any place or -1."""
        out = np.full(len(keys), -1, np.int64)
        todo = np.arange(len(keys))
        for level, (bits, rank, first, m) in enumerate(zip(self.bits, self.rank, self.first, self.m, strict=True)):
            if not len(todo):
                break
            at = self._slot(keys[todo], level, m)
            byte, bit = at >> 3, at & 7
            hit = (bits[byte] >> (7 - bit).astype(np.uint8)) & 1 == 1
            b, y = bits[byte[hit]], bit[hit]
            below = np.unpackbits((b.astype(np.uint16) >> (8 - y).astype(np.uint16)).astype(np.uint8)[:, None], axis=1).sum(1)
            out[todo[hit]] = first + rank[byte[hit]] + below
            todo = todo[~hit]
        return out


class Shard:
    """The arrays of one shard behind their perfect hash."""

    def __init__(self, keys: np.ndarray, n_docs: np.ndarray, keeper: np.ndarray):
        self.hash = PerfectHash(keys)
        at = self.hash.index(keys)
        self.print = np.zeros(len(keys), np.uint64)
        self.n_docs = np.zeros(len(keys), np.int64)
        self.keeper = np.zeros(len(keys), np.int64)
        self.print[at], self.n_docs[at], self.keeper[at] = keys, n_docs, keeper

    def probe(self, keys: np.ndarray, min_docs: int) -> tuple[np.ndarray, np.ndarray]:
        at = self.hash.index(keys)
        at[at < 0] = 0
        return (self.print[at] == keys) & (self.n_docs[at] >= min_docs), self.keeper[at]


class Table:
    """Shards of one round: probe() tells which line keys are repeated and which document keeps them."""

    def __init__(self, keys: np.ndarray, n_docs: np.ndarray, keeper: np.ndarray, min_docs: int = 1, shards: int = 16):
        self.n, self.min_docs = shards, min_docs
        of = (keys >> U(58)).astype(np.int64) % shards
        self.shards = {int(s): Shard(keys[of == s], n_docs[of == s], keeper[of == s]) for s in np.unique(of)}

    def probe(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        found, keeper = np.zeros(len(keys), bool), np.zeros(len(keys), np.int64)
        of = (keys >> U(58)).astype(np.int64) % self.n
        for s, shard in self.shards.items():
            mine = np.flatnonzero(of == s)
            if len(mine):
                found[mine], keeper[mine] = shard.probe(keys[mine], self.min_docs)
        return found, keeper


def _dropped(batch, table: Table, min_chars: int):
    """For each slice: first row, data, offsets, line rows, starts, ends and whether each line goes."""
    ids = batch.column(0)
    known = np.array(ids.is_valid())
    doc = ids.fill_null(0).to_numpy(zero_copy_only=False)
    for lo, hi, data, offs in K.slices(batch.column(1)):
        row, starts, ends, at, h = line_keys(data, offs, min_chars)
        found, keeper = table.probe(h)
        r = row[at] + lo
        gone = np.zeros(len(row), bool)
        gone[at] = found & ~(known[r] & (doc[r] == keeper))
        yield lo, hi, data, offs, row, starts, ends, gone


def _apply(table: Table, min_chars: int):
    def run(batches):
        for b in batches:
            other = [i for i in range(b.num_columns) if i != 1]
            names = [*[b.schema.names[i] for i in other], "text", "n_lines", "n_dropped", "kept_sha256"]
            for lo, hi, data, offs, row, starts, ends, gone in _dropped(b, table, min_chars):
                per = K.per_row(row, hi - lo)
                raw = data.tobytes()
                drops = np.add.reduceat(gone, per[:-1], dtype=np.int64)
                text = []
                for i in range(hi - lo):
                    if drops[i]:
                        a, z = per[i], per[i + 1]
                        text.append(b"\n".join(raw[s:e] for s, e, g in zip(starts[a:z], ends[a:z], gone[a:z], strict=True) if not g))
                    else:
                        text.append(raw[offs[i] : offs[i + 1]])
                body = pa.array(text, pa.binary()).cast(pa.string())
                hashes = pa.array([hashlib.sha256(t).hexdigest() for t in text])
                part = b.slice(lo, hi - lo)
                yield pa.RecordBatch.from_arrays([*[part.column(i) for i in other], body, pa.array(np.diff(per)), pa.array(drops), hashes], names)

    return run


def _numbers(table: Table, min_chars: int):
    def run(batches):
        for b in batches:
            for lo, hi, _, _, row, _, _, gone in _dropped(b, table, min_chars):
                per = K.per_row(row, hi - lo)
                g = np.flatnonzero(gone)
                r = row[g]
                heads = np.flatnonzero(np.concatenate([[True], r[1:] != r[:-1]])) if len(r) else r
                if len(heads):
                    yield pa.record_batch([b.column(2).take(pa.array(r[heads] + lo)), pa.array([x.astype(np.int64).tolist() for x in np.split(g - per[r], heads[1:])], pa.list_(pa.int64()))], ["_row", "gone"])

    return run


def _pairs(min_chars: int):
    """(key, doc_id) of every line, each once for a batch."""

    def run(batches):
        for b in batches:
            doc = b.column(0).to_numpy(zero_copy_only=False)
            for lo, _, data, offs in K.slices(b.column(1)):
                row, _, _, at, h = line_keys(data, offs, min_chars)
                both = np.unique(np.stack([h.view(np.int64), doc[row[at] + lo]], 1), axis=0) if len(h) else np.zeros((0, 2), np.int64)
                yield pa.record_batch([pa.array(both[:, 0]), pa.array(both[:, 1])], ["key", "doc_id"])

    return run


def repeated_lines(docs: DataFrame, min_chars: int = 40, min_docs: int = 5) -> DataFrame:
    """(key, n_docs, keeper) of every line key that is long enough and in enough different documents.

    Documents of one row, as a rule all, are counted in place.  Those of several rows (found by a count of doc_ids, which is
    a few bytes a row) send (key, doc_id) pairs, of which each counts once.
    """
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    again = K.materialise(rows.where("doc_id IS NOT NULL").groupBy("doc_id").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("doc_id", F.lit(True).alias("_again")))
    kinds = "key long, n_docs long, keeper long"
    if again.isEmpty():
        part = rows.mapInArrow(_count(min_chars), kinds)
    else:
        flagged = rows.join(again, "doc_id", "left")
        part = flagged.where("_again IS NULL").select("doc_id", "text").mapInArrow(_count(min_chars), kinds)
        pairs = flagged.where("_again").select("doc_id", "text").mapInArrow(_pairs(min_chars), "key long, doc_id long").distinct()
        part = part.unionByName(pairs.groupBy("key").agg(F.count(F.lit(1)).alias("n_docs"), F.max("doc_id").alias("keeper")))
    return part.groupBy("key").agg(F.sum("n_docs").alias("n_docs"), F.max("keeper").alias("keeper")).where(F.col("n_docs") >= min_docs)


def line_dedup(docs: DataFrame, min_chars: int = 40, min_docs: int = 5, round_bytes: int = 96 << 20) -> DataFrame:
    """Every row of ``docs`` with the kept text and n_lines, n_dropped, kept_sha256.

    A key has 8 bytes of fingerprint, 8 of count, 8 of keeper and about 6 bits of hash, so a round holds
    round_bytes / 32 keys.
    """
    clash = {"n_lines", "n_dropped", "kept_sha256"}
    docs = docs.select(*[c for c in docs.columns if c not in clash])
    other = [c for c in docs.columns if c not in ("doc_id", "text")]
    hot = K.materialise(repeated_lines(docs, min_chars, min_docs))
    n = hot.count()
    rounds = max(1, -(-n * 32 // round_bytes))
    rows = docs.select("doc_id", F.col("text").cast("string").alias("text"), *other)

    def load(k: int) -> Table:
        mine = hot if rounds == 1 else hot.where(F.pmod(F.shiftright("key", 20), F.lit(rounds)) == k)
        t = mine.toArrow()
        return Table(*(t.column(i).to_numpy().astype(np.int64).view(dt) for i, dt in enumerate((np.uint64, np.int64, np.int64))), min_docs)

    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema if f.name != "text")
    out = f"{kinds}, text string, n_lines long, n_dropped long, kept_sha256 string"
    if rounds == 1:
        return rows.mapInArrow(_apply(load(0), min_chars), out).select(*docs.columns, *sorted(clash))
    # a row is named by 128 bits of hash of what it holds: equal rows have equal lines to drop
    row_id = F.concat_ws(":", F.xxhash64("doc_id", "text"), F.xxhash64(F.lit("row"), "text", "doc_id"))
    gone = None
    for k in range(rounds):
        part = K.materialise(rows.select(F.col("doc_id").cast("long"), "text", row_id.alias("_row")).mapInArrow(_numbers(load(k), min_chars), "_row string, gone array<long>").distinct())
        gone = part if gone is None else gone.unionByName(part)
    gone = gone.groupBy("_row").agg(F.flatten(F.collect_list("gone")).alias("_gone"))
    lines = F.split(F.coalesce("text", F.lit("")), "\n", -1)
    kept = F.filter(F.col("_lines"), lambda x, i: ~F.array_contains(F.coalesce("_gone", F.array().cast("array<long>")), i.cast("long")))
    return (
        rows.withColumn("_row", row_id).join(gone, "_row", "left").withColumn("_lines", lines).withColumn("text", F.array_join(kept, "\n"))
        .select(*docs.columns, F.sha2("text", 256).alias("kept_sha256"), F.coalesce(F.size("_gone"), F.lit(0)).cast("long").alias("n_dropped"), F.size("_lines").cast("long").alias("n_lines"))
    )
