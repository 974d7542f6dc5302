"""Document fingerprints by a randomised edit embedding (operator 10).

A text is walked by shared random bits: at step j the character under the cursor is put out and the
cursor moves on if the bit for (j, character) is 1; after three steps for each character the walk ends.
Two texts at a small edit distance fall back into step, so that the Hamming distance of what they put
out follows their edit distance.  A fingerprint samples the walk: step j belongs to level L if a hash of
j ends in L zero bits, and a text of n steps keeps the steps of the level that leaves it about
``SAMPLES`` to twice as many of them, four hashed bits of each.  Levels are nested, so two fingerprints
are compared at the coarser of their levels; steps that only one text has count as different, and the
agreement that chance gives is taken off.

``near_pairs`` finds near copies: bands of sampled steps at a level common to neighbouring lengths are
the keys, all rows of a bucket meet, in blocks of bounded size, and pairs are verified by likeness.  It
is an approximate search: copies that share no band are missed, and its recall is measured in the tests.

Rules for odd input: null is the empty text, whose fingerprint is ``0:``; two empty texts have likeness
1; equal texts have equal fingerprints; rows with equal doc_id follow one another in text order; the
document after the last is the first, which for a single row is itself; null doc_ids come last.
"""

from __future__ import annotations

import functools
import hashlib
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from . import kernel as K

U = np.uint64
SAMPLES = 256
RATE = 3
PAST = 103  # "g" stands where the walk had passed the end of the text
HEX = np.frombuffer(b"0123456789abcdef", np.uint8)
_CLASSES = 4096
_steps: dict[str, np.ndarray] = {}


def _shared(n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For steps up to n: the step's hash, its level (zero bits at the end), and from these nothing else."""
    if len(_steps.get("key", ())) < n:
        size = max(1 << 16, 1 << int(n - 1).bit_length())
        key = K.mix(np.arange(size, dtype=np.uint64) + U(0x51ED270B))
        low = key & (~key + U(1))
        _steps["key"] = key
        _steps["level"] = np.where(key == 0, 64, np.log2(np.maximum(low, 1).astype(np.float64))).astype(np.int64)
        # one random word for each step; a character class picks its bit after mixing
        _steps["word"] = K.mix(key)
    return _steps["key"][:n], _steps["level"][:n], _steps["word"][:n]


_char_mix = (K.mix(np.arange(_CLASSES, dtype=np.uint64) + U(99)) >> U(32)).astype(np.uint32)


def level_of(steps: int) -> int:
    return max(0, (steps // SAMPLES).bit_length() - 1)


def _moves(word: int, chars: np.ndarray) -> np.ndarray:
    x = (_char_mix[chars & (_CLASSES - 1)] ^ np.uint32(word & 0xFFFFFFFF)) * np.uint32(0x9E3779B1)
    return (x >> np.uint32(31)).astype(np.int64)


def _symbol(chars: np.ndarray) -> np.ndarray:
    return ((chars.astype(np.uint32) * np.uint32(2654435761)) >> np.uint32(28)).astype(np.uint8)


class Walks:
    """Many walks side by side over one array of code points; the few that go on for long end one by one."""

    def __init__(self, chars: np.ndarray, start: np.ndarray, size: np.ndarray):
        self.chars, self.start, self.size = chars, start, size

    def run(self, cursor: np.ndarray, first: np.ndarray, last: np.ndarray, level: np.ndarray, save: np.ndarray | None = None):
        """Walk i takes steps first[i] .. last[i] - 1 from ``cursor``.  Gives the sampled (walk, step, symbol) arrays and, where ``save`` tells a place, the step and cursor at which the walk came to it."""
        n = len(self.size)
        top = int(last.max()) if n else 0
        _, step_level, word = _shared(max(1, top))
        who, when, what = [], [], []
        came_step, came = np.full(n, -1, np.int64), np.zeros(n, np.int64)
        order = np.argsort(first, kind="stable")
        entered, live = 0, np.zeros(0, np.int64)
        j = int(first.min()) if n else 0
        chars = self.chars
        while True:
            while entered < n and first[order[entered]] <= j:
                more = int(np.searchsorted(first[order], j, "right"))
                live = np.concatenate([live, order[entered:more]])
                entered = more
            if not len(live):
                if entered >= n:
                    break
                j = int(first[order[entered]])
                continue
            if len(live) < 24 and entered >= n:
                break
            until = min(j + 128, int(last[live].min()), int(first[order[entered]]) if entered < n else 1 << 60)
            pos, at, end, lev = cursor[live], self.start[live], self.size[live], level[live]
            goal = save[live] if save is not None else None
            due = came_step[live] < 0 if save is not None else None
            words_ = word[j:until].tolist()
            levels = step_level[j:until].tolist()
            absolute, stop = pos + at, at + end
            goal_at = goal + at if save is not None else None
            least = int(lev.min())
            # a cursor moves by one at most, so places further away than the run of steps are not asked for
            watch = save is not None and due.any() and int((goal_at - absolute)[due].min()) <= until - j
            for k, (w, sl) in enumerate(zip(words_, levels, strict=True)):
                inside = absolute < stop
                c = chars[np.where(inside, absolute, 0)]
                if watch:
                    now = due & (absolute >= goal_at)
                    if now.any():
                        came_step[live[now]], came[live[now]] = j + k, absolute[now] - at[now]
                        due &= ~now
                if sl >= least:
                    take = (lev <= sl) & inside
                    if take.any():
                        who.append(live[take])
                        when.append(np.full(int(take.sum()), j + k))
                        what.append(_symbol(c[take]))
                absolute += _moves(w, c) & inside
            cursor[live] = absolute - at
            j = until
            live = live[(last[live] > j) & (cursor[live] < self.size[live])]
        for i in live:  # few long walks: plain Python is faster than arrays of a few
            text = chars[self.start[i] : self.start[i] + self.size[i]]
            mixed, symbols = _char_mix[text & (_CLASSES - 1)].tolist(), _symbol(text)
            pos, size, lev, goal = int(cursor[i]), int(self.size[i]), int(level[i]), int(save[i]) if save is not None and came_step[i] < 0 else -1
            steps, got = [], []
            begin, words_, levels = j, word[j : last[i]].tolist(), step_level[j : last[i]].tolist()
            for k, (w, sl) in enumerate(zip(words_, levels, strict=True)):
                if goal >= 0 and pos >= goal:
                    came_step[i], came[i], goal = begin + k, pos, -1
                if pos >= size:
                    break
                if sl >= lev:
                    steps.append(begin + k)
                    got.append(pos)
                if ((mixed[pos] ^ (w & 0xFFFFFFFF)) * 0x9E3779B1) & 0x80000000:
                    pos += 1
            if steps:
                who.append(np.full(len(steps), i))
                when.append(np.array(steps))
                what.append(symbols[np.array(got)])
        none = np.zeros(0, np.int64)
        if save is not None:
            late = came_step < 0
            came_step[late], came[late] = last[late], save[late]
        return (np.concatenate(who) if who else none), (np.concatenate(when) if when else none), (np.concatenate(what) if what else none.astype(np.uint8)), came_step, came


class Prints:
    """Sampled walks of some texts: step counts, and for each text its sampled steps and symbols, in step order."""

    def __init__(self, steps: np.ndarray, who: np.ndarray, when: np.ndarray, what: np.ndarray):
        o = np.lexsort((when, who))
        self.steps, self.when, self.what = steps, when[o], what[o]
        self.per = np.searchsorted(who[o], np.arange(len(steps) + 1))

    def text(self, i: int) -> str:
        n = int(self.steps[i])
        _, level, _ = _shared(max(1, n))
        want = np.flatnonzero(level[:n] >= level_of(n))
        out = np.full(len(want), PAST, np.uint8)
        a, z = self.per[i], self.per[i + 1]
        out[np.searchsorted(want, self.when[a:z])] = HEX[self.what[a:z]]
        return f"{n}:{out.tobytes().decode()}"


_wanted: dict[tuple[int, int], np.ndarray] = {}


def _parse(print_: str) -> tuple[int, np.ndarray, np.ndarray]:
    n, _, body = print_.partition(":")
    n = int(n)
    lev, size = level_of(n), len(_shared(max(1 << 16, n))[0]) and len(_steps["key"])
    if (lev, size) not in _wanted:
        _wanted[lev, size] = np.flatnonzero(_steps["level"] >= lev)
    return n, _wanted[lev, size][: len(body)], np.frombuffer(body.encode(), np.uint8)


def likeness(a: str, b: str) -> float:
    """From 0 to 1: how much of two walks agrees, less what chance gives."""
    if a == b:
        return 1.0
    (n, sa, xa), (m, sb, xb) = _parse(a), _parse(b)
    if not n or not m:
        return 0.0
    top = max(level_of(n), level_of(m))
    level = _steps["level"]
    ka, kb = level[sa] >= top, level[sb] >= top
    sa, xa, sb, xb = sa[ka], xa[ka], sb[kb], xb[kb]
    total = max(len(sa), len(sb))
    if not total:
        return 0.0
    xa, xb = (np.pad(x, (0, total - len(x)), constant_values=PAST) for x in (xa, xb))
    on = (xa != PAST) | (xb != PAST)
    chance = 0.09 * float(((xa != PAST) & (xb != PAST)).sum())
    same = float((on & (xa == xb)).sum())
    return float(min(1.0, max(0.0, (same - chance) / max(on.sum() - chance, 1e-9))))


def bands(print_: str, rows: int = 6) -> list[int]:
    """Keys of runs of ``rows`` sampled symbols, at the fingerprint's level and the next coarser one.

    Texts whose lengths differ by less than a factor of two share one of the levels.
    """
    n, steps, symbols = _parse(print_)
    out = []
    for lev in (level_of(n), level_of(n) + 1):
        x = symbols[(_steps["level"][steps] >= lev) & (symbols != PAST)]
        size = min(len(x), rows)
        for k in range(len(x) // size if size else 0):
            out.append(zlib.crc32(x[k * size : k * size + size].tobytes(), lev * 4096 + k) << 20 | lev << 12 | k)
    return out


def near_pairs(docs: DataFrame, least: float = 0.5, rows: int = 6, block: int = 512) -> DataFrame:
    """(a, b, likeness): all pairs of different fingerprints with a band in common, verified.

    Rows with equal fingerprints are linked to the smallest of their doc_ids, which stands for them in all other
    pairs, so a bucket holds one row for each different fingerprint.  A bucket is cut into blocks of about ``block`` rows, and
    any two blocks meet in a join key of their own; a pair is verified only in its first common band.
    """
    def run(batches):
        for b in batches:
            texts = [t.as_py() or b"" for t in b.column(1).cast(pa.binary())]
            prints = fingerprints(texts)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(prints)], ["id", "print"])

    def keys(batches):
        for b in batches:
            found = [bands(p, rows) for p in b.column(1).to_pylist()]
            at = pa.array(np.repeat(np.arange(len(found)), [len(f) for f in found]))
            yield pa.RecordBatch.from_arrays([b.column(0).take(at), b.column(1).take(at), pa.array([k for f in found for k in f], pa.int64())], ["id", "print", "key"])

    def verify(batches):
        every = functools.lru_cache(4 * block)(lambda p: frozenset(bands(p, rows)))
        for batch in batches:
            out = []
            for a, b, p, q, key in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if key == min(every(p) & every(q)) and (x := likeness(p, q)) >= least:
                    out.append((a, b, x))
            yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in out], pa.int64()), pa.array([r[1] for r in out], pa.int64()), pa.array([r[2] for r in out], pa.float64())], ["a", "b", "likeness"])

    rows_ = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).where("doc_id IS NOT NULL")
    every = K.materialise(rows_.mapInArrow(run, "id long, print string"))
    one = every.groupBy("print").agg(F.min("id").alias("id"))
    same = every.join(one.withColumnRenamed("id", "first"), "print").where("id <> first").select(F.col("first").alias("a"), F.col("id").alias("b"), F.lit(1.0).alias("likeness"))
    keyed = one.select("id", "print").mapInArrow(keys, "id long, print string, key long")
    sizes = keyed.groupBy("key").agg(F.count("*").alias("n")).where("n > 1")
    own = F.pmod(F.xxhash64("print"), F.ceil(F.col("n") / block))
    crowd = keyed.join(sizes, "key").withColumn("own", own).withColumn("last", F.ceil(F.col("n") / block) - 1)
    left = crowd.select("key", F.col("own").alias("i"), F.explode(F.sequence("own", "last")).alias("j"), F.col("id").alias("a"), F.col("print").alias("p"))
    right = crowd.select("key", F.explode(F.sequence(F.lit(0).cast("long"), "own")).alias("i"), F.col("own").alias("j"), F.col("id").alias("b"), F.col("print").alias("q"))
    met = left.join(right, ["key", "i", "j"]).where("a <> b AND (i < j OR a < b)").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"), "p", "q", "key")
    near = met.mapInArrow(verify, "a long, b long, likeness double").groupBy("a", "b").agg(F.max("likeness").alias("likeness"))
    return same.unionByName(near)


def code_point_array(data: np.ndarray) -> np.ndarray:
    return np.frombuffer(data.tobytes().decode("utf-8").encode("utf-32-le"), np.uint32)


def fingerprints(texts: list[bytes]) -> list[str]:
    """Fingerprints of whole UTF-8 texts."""
    chars = [code_point_array(np.frombuffer(t, np.uint8)) for t in texts]
    size = np.array([len(c) for c in chars], np.int64)
    start = np.concatenate([[0], np.cumsum(size)])[:-1]
    every = np.concatenate([*chars, np.zeros(1, np.uint32)])
    steps = RATE * size
    level = np.array([level_of(int(s)) for s in steps], np.int64)
    who, when, what, _, _ = Walks(every, start, size).run(np.zeros(len(size), np.int64), np.zeros(len(size), np.int64), steps, level)
    p = Prints(steps, who, when, what)
    return [p.text(i) for i in range(len(size))]


def ordered_neighbours(docs: DataFrame, parts: int) -> tuple[DataFrame, int]:
    """(doc_id, text, _b, _end): rows in buckets of descending doc_id; each bucket ends with a copy of the row that follows it.

    Bucket bounds are quantiles of doc_id: ``parts`` numbers, whatever the size of the input.
    """
    rows = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(-(2**63))).alias("_key"), "doc_id", F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    cuts = rows.agg(F.percentile_approx("_key", F.array(*[F.lit((i + 1) / parts) for i in range(parts - 1)]), 100 * parts) if parts > 1 else F.array().cast("array<long>")).first()[0] or []
    cuts = np.unique(np.array(cuts, np.int64))

    def place(batches):
        for b in batches:
            key = b.column(0).to_numpy(zero_copy_only=False)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(len(cuts) - np.searchsorted(cuts, key, "left"))], ["_key", "doc_id", "text", "_b"])

    rows = rows.mapInArrow(place, "_key long, doc_id long, text string, _b long")
    ids = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(-(2**63))).alias("_key")).mapInArrow(
        lambda batches: (pa.RecordBatch.from_arrays([b.column(0), pa.array(len(cuts) - np.searchsorted(cuts, b.column(0).to_numpy(zero_copy_only=False), "left"))], ["_key", "_b"]) for b in batches), "_key long, _b long")
    first = sorted((r["_b"], r["k"]) for r in ids.groupBy("_b").agg(F.max("_key").alias("k")).collect())  # at most ``parts`` rows
    used = [b for b, _ in first]
    before = {k: used[i - 1] for i, (_, k) in enumerate(first)}
    if not first:
        return rows.withColumn("_end", F.lit(False)), 0
    heads = rows.where(F.col("_key").isin([k for _, k in first]))
    target = F.element_at(F.create_map(*[x for k, b in before.items() for x in (F.lit(k).cast("long"), F.lit(b).cast("long"))]), F.col("_key"))
    heads = heads.groupBy("_key").agg(F.min("text").alias("text")).select("_key", F.col("_key").alias("doc_id"), "text", target.alias("_b"), F.lit(True).alias("_end"))
    return rows.withColumn("_end", F.lit(False)).unionByName(heads), len(used)


def _group(ids, texts: list[bytes], after: list[bytes]) -> pa.RecordBatch:
    chars = [code_point_array(np.frombuffer(t, np.uint8)) for t in texts]
    size = np.array([len(c) for c in chars], np.int64)
    third = size // 3
    tails, edited = [], []
    for i, (t, a) in enumerate(zip(texts, after, strict=True)):
        tail = a.decode()[: third[i]] if third[i] else ""
        tails.append(code_point_array(np.frombuffer(tail.encode(), np.uint8)))
        keep = t if not third[i] else t.decode()[: size[i] - third[i]].encode()
        edited.append(keep + tail.encode())
    n = len(texts)
    start = np.concatenate([[0], np.cumsum(size)])
    every = np.concatenate([*chars, np.zeros(1, np.uint32)])
    steps = RATE * size
    level = np.array([level_of(int(s)) for s in steps], np.int64)
    kept = size - third
    new_size = kept + np.array([len(t) for t in tails], np.int64)
    new_steps = RATE * new_size
    new_level = np.array([level_of(int(s)) for s in new_steps], np.int64)
    zero = np.zeros(n, np.int64)
    # one walk serves both texts as far as they are equal
    who, when, what, at_step, at = Walks(every, start[:-1], size).run(zero.copy(), zero, steps, np.minimum(level, new_level), kept)
    mine = _shared(max(1, int(steps.max(initial=0)) + 1))[1]
    own = mine[when] >= level[who] if len(when) else np.zeros(0, bool)
    first = Prints(steps, who[own], when[own], what[own])
    shared = (when < np.minimum(at_step, new_steps)[who]) & (mine[when] >= new_level[who]) if len(when) else np.zeros(0, bool)
    lens = np.array([len(t) for t in tails], np.int64)
    tail_start = np.concatenate([[0], np.cumsum(lens)])[:-1]
    w2, t2, x2, _, _ = Walks(np.concatenate([*tails, np.zeros(1, np.uint32)]), tail_start, lens).run(at - kept, np.minimum(at_step, new_steps), new_steps, new_level)
    second = Prints(new_steps, np.concatenate([who[shared], w2]), np.concatenate([when[shared], t2]), np.concatenate([what[shared], x2]))
    a, b = [first.text(i) for i in range(n)], [second.text(i) for i in range(n)]
    return ids, size, [hashlib.sha256(e).hexdigest() for e in edited], a, b


def edit_fingerprints(docs: DataFrame, parts: int | None = None, group_bytes: int = 8 << 20) -> DataFrame:
    """Per document: n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next."""
    parts = parts or int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows, used = ordered_neighbours(docs.select("doc_id", "text"), parts)
    rows = rows.repartitionById(max(1, used), F.col("_b").cast("int")).sortWithinPartitions("_b", "_end", F.desc("_key"), "text")
    out = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double, bands array<long>"
    names = [x.split()[0] for x in out.split(", ")]  # bands: keys for candidate search

    def run(batches):
        ids, texts, nexts, held = [], [], [], 0
        previous = None  # bucket, doc_id, text of the row that waits for the row after it

        def flush():
            doc, size, sha, a, b = _group(ids, texts, nexts)
            following = dict(zip(texts, a, strict=True))
            rest = [t for t in dict.fromkeys(nexts) if t not in following]
            following.update(zip(rest, fingerprints(rest), strict=True))
            near = [likeness(x, y) for x, y in zip(a, b, strict=True)]
            near_next = [likeness(x, following[t]) for x, t in zip(a, nexts, strict=True)]
            return pa.RecordBatch.from_arrays([pa.array(doc, pa.int64()), pa.array(size), pa.array(sha), pa.array(a), pa.array(b), pa.array(near), pa.array(near_next), pa.array([bands(x) for x in a], pa.list_(pa.int64()))], names)

        for batch in batches:
            bucket, end, doc = batch.column(3).to_numpy(zero_copy_only=False), batch.column(4).to_pylist(), batch.column(1).to_pylist()
            for i, text in enumerate(batch.column(2).cast(pa.binary())):
                t = text.as_py()
                if previous is not None and previous[0] == bucket[i]:
                    ids.append(previous[1])
                    texts.append(previous[2])
                    nexts.append(t)
                    held += len(t)
                    if held >= group_bytes:
                        yield flush()
                        ids, texts, nexts, held = [], [], [], 0
                previous = None if end[i] else (bucket[i], doc[i], t)
        if ids:
            yield flush()

    return rows.select("_key", "doc_id", "text", "_b", "_end").mapInArrow(run, out)
