"""Benchmark decontamination by BM25 retrieval with block-max bounds and overlap checks (operator 6).

Test items are indexed by term; every passage (overlapping windows, each at least twice as long as the
longest item, so that a whole item lies in one of them) is a query.  Scores are BM25 over the items'
own weights, as a share of what an item gives itself.  Postings are in blocks of ``BLOCK`` items and
each term has its largest weight in each block.  For all passages of a slice the block bounds are
summed side by side; a passage and block whose bound stays under the threshold are skipped whole, and
the rest go through a document-at-a-time WAND over the block's postings, so every item at or above the
threshold is found.  A hit counts if the passage also holds enough of the item's question and of its
answer (its last sentence), in word runs.

The index is cut into shards of ``shard_items`` items; each shard is broadcast (its size is bounded by
``shard_chars``) and takes a pass over the texts, so that the benchmark may be of any size.

Rules for odd input: null, empty and wordless texts and items match nothing; repeated items and rows
are reported each; an empty benchmark gives an empty result; items shorter than ``min_terms`` words
match only where all their words stand in one run.
"""

from __future__ import annotations

import heapq
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from . import kernel as K

U = np.uint64
BLOCK = 4
_TERM = K.LETTER.copy()
_TERM[48:58] = True


def terms(data: np.ndarray, offs: np.ndarray):
    """Hash and row of every run of letters and digits, in order."""
    starts, ends, row = K.words(np.where(_TERM[data], np.uint8(97), np.uint8(32)), offs)
    return K.Spans(K.fold_case(data)).hash(starts, ends), row


def runs(h: np.ndarray, k: int) -> np.ndarray:
    """Hashes of k terms in a row; fewer terms than k make one run, no terms none."""
    if len(h) < k:
        k = len(h)
    if not k:
        return h[:0]
    out = np.zeros(len(h) - k + 1, np.uint64)
    for j in range(k):
        out = K.mix(out * U(31) + h[j : len(h) - k + 1 + j])
    return out


class Item:
    def __init__(self, item_id: int, text: str, k: int):
        parts = [p for p in re.split(r"(?<=[.!?])\s+|\n+", text.strip()) if p]
        question, answer = (" ".join(parts[:-1]), parts[-1]) if len(parts) > 1 else (text, "")
        get = lambda t: terms(*K.column(pa.array([t], pa.string())))[0]
        self.id, self.all = item_id, get(text)
        self.question, self.answer = get(question), get(answer)
        if len(self.answer) < 2 or len(self.question) < 2:  # too short to stand for itself
            self.question, self.answer = self.all, self.all[:0]
        self.q_runs, self.a_runs = np.unique(runs(self.question, k)), np.unique(runs(self.answer, k))


class Index:
    """Index of a shard of items; ``statistics`` gives number, mean length and term frequencies over all items."""

    def __init__(self, items: list[Item], k1: float = 1.2, b: float = 0.75, statistics=None):
        self.items = items = [i for i in items if len(i.all)]
        n = len(items)
        pairs = [np.unique(i.all, return_counts=True) for i in items]
        self.vocabulary = np.unique(np.concatenate([p[0] for p in pairs])) if n else np.zeros(0, np.uint64)
        at = [np.searchsorted(self.vocabulary, p[0]) for p in pairs]
        df = np.bincount(np.concatenate(at), minlength=len(self.vocabulary)) if n else np.zeros(0)
        whole, mean = n, np.mean([len(i.all) for i in items]) if n else 1
        if statistics is not None:
            whole, mean, df = statistics(self.vocabulary)
        idf = np.log1p((whole - df + 0.5) / (df + 0.5))
        self.n_blocks = -(-n // BLOCK)
        self.bound = np.zeros((len(self.vocabulary), max(1, self.n_blocks)), np.float32)
        self.postings: list[dict[int, list[tuple[int, float]]]] = [{} for _ in range(self.n_blocks)]
        for i, (t, (_, tf)) in enumerate(zip(at, pairs, strict=True)):
            w = idf[t] * tf * (k1 + 1) / (tf + k1 * (1 - b + b * len(items[i].all) / mean))
            w = w / w.sum()
            block = i // BLOCK
            np.maximum.at(self.bound[:, block], t, np.nextafter(w.astype(np.float32), np.float32(2)))
            for term, weight in zip(t.tolist(), w.tolist(), strict=True):
                self.postings[block].setdefault(term, []).append((i, weight))
        self.longest = max((len(i.all) for i in items), default=1)
        self.filter = np.zeros(1 << 16, bool)
        self.filter[(self.vocabulary >> U(48)).astype(np.int64)] = True

    def lookup(self, h: np.ndarray) -> np.ndarray:
        """The number of each term in the vocabulary, -1 for others."""
        out = np.full(len(h), -1, np.int64)
        if len(self.vocabulary):
            may = np.flatnonzero(self.filter[(h >> U(48)).astype(np.int64)])
            at = np.searchsorted(self.vocabulary, h[may])
            at[at == len(self.vocabulary)] = 0
            hit = self.vocabulary[at] == h[may]
            out[may[hit]] = at[hit]
        return out

    def wand(self, block: int, query: list[int], least: float) -> list[tuple[int, float]]:
        """Items of a block whose score over the query's terms is at least ``least``."""
        lists = [(self.postings[block][t], float(self.bound[t, block])) for t in query if t in self.postings[block]]
        cursor = [[p[0][0], k, 0] for k, (p, _) in enumerate(lists)]
        heapq.heapify(cursor)
        found = []
        while cursor:
            # pivot: the first item at which the bounds of the lists in front reach the threshold
            front, total, pivot = [], 0.0, None
            while cursor:
                c = heapq.heappop(cursor)
                front.append(c)
                total += lists[c[1]][1]
                if total >= least:
                    pivot = c[0]
                    break
            if pivot is None:
                break
            if front[0][0] == pivot:
                while cursor and cursor[0][0] == pivot:
                    front.append(heapq.heappop(cursor))
                score = sum(lists[k][0][p][1] for _, k, p in front)
                if score >= least:
                    found.append((pivot, score))
                pivot += 1
            for _, k, p in front:
                postings = lists[k][0]
                while p < len(postings) and postings[p][0] < pivot:
                    p += 1
                if p < len(postings):
                    heapq.heappush(cursor, [postings[p][0], k, p])
        return found


def search(index: Index, h: np.ndarray, row: np.ndarray, least: float):
    """(row, item, score, first term, last term) of every passage and item at or above the threshold."""
    stride = max(64, index.longest)
    known = index.lookup(h)
    at = np.flatnonzero(known >= 0)
    if not len(at):
        return
    first = np.searchsorted(row, row[at])
    pos, term = at - first, known[at]
    piece = pos // stride
    # each term is in the windows [piece - 1, piece + 1) strides; a window is (row, number)
    r = np.concatenate([row[at], row[at]])
    w = np.concatenate([piece, piece - 1])
    t = np.concatenate([term, term])
    ok = w >= 0
    r, w, t = r[ok], w[ok], t[ok]
    o = np.lexsort((t, w, r))
    r, w, t = r[o], w[o], t[o]
    new = np.ones(len(r), bool)
    new[1:] = (r[1:] != r[:-1]) | (w[1:] != w[:-1]) | (t[1:] != t[:-1])
    r, w, t = r[new], w[new], t[new]
    head = np.flatnonzero(np.concatenate([[True], (r[1:] != r[:-1]) | (w[1:] != w[:-1])]))
    for a in range(0, len(head), 4096):  # a bounded matrix of bounds at a time
        heads = head[a : a + 4096]
        end = head[a + 4096] if a + 4096 < len(head) else len(r)
        bound = np.add.reduceat(index.bound[t[heads[0] : end]], heads - heads[0], axis=0)
        for i, block in zip(*np.nonzero(bound >= least - 1e-4), strict=True):
            lo = heads[i]
            hi = heads[i + 1] if i + 1 < len(heads) else end
            start = int(w[lo]) * stride
            for item, score in index.wand(int(block), t[lo:hi].tolist(), least):
                yield int(r[lo]), item, score, start, start + 2 * stride


def corpus_statistics(items: DataFrame, vocabulary: np.ndarray) -> tuple[int, float, np.ndarray]:
    """Number of items with terms, their mean length, and in how many items each term of a shard's vocabulary is."""
    def count(batches):
        for b in batches:
            n = size = 0
            df = np.zeros(len(vocabulary), np.int64)
            for _, _, data, offs in K.slices(b.column(0)):
                h, row = terms(data, offs)
                n, size = n + len(np.unique(row)), size + len(h)
                key = np.unique(np.stack([row.astype(np.uint64), h]), axis=1)[1]
                at = np.minimum(np.searchsorted(vocabulary, key), len(vocabulary) - 1)
                df += np.bincount(at[vocabulary[at] == key], minlength=len(vocabulary))
            some = np.flatnonzero(df)
            yield pa.RecordBatch.from_arrays([pa.array(np.append(some, [-1, -2])), pa.array(np.append(df[some], [n, size]))], ["term", "n"])

    out = np.zeros(len(vocabulary), np.int64)
    n = size = 0
    for r in items.select("text").mapInArrow(count, "term long, n long").groupBy("term").agg(F.sum("n").alias("n")).toLocalIterator():
        if r["term"] == -1:
            n = r["n"]
        elif r["term"] == -2:
            size = r["n"]
        else:
            out[r["term"]] = r["n"]
    return n, size / max(1, n), out


def _covered(part: np.ndarray, present: np.ndarray) -> float:
    return float(np.isin(part, present).mean()) if len(part) else 1.0


def contaminated(docs: DataFrame, items: DataFrame, least: float = 0.5, question: float = 0.6, answer: float = 0.5, run: int = 4, min_terms: int = 4, shard_items: int = 1024, shard_chars: int = 2 << 20) -> DataFrame:
    """(doc_id, item_id, score, question_overlap, answer_overlap) of every document and item that it holds."""
    spark = docs.sparkSession
    items = items.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text")).where("text IS NOT NULL")
    size = items.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.length("text")), F.lit(0))).first()
    shards = max(1, -(-size[0] // shard_items), -(-size[1] // shard_chars))
    out = "doc_id long, item_id long, score double, question_overlap double, answer_overlap double"
    names = [x.split()[0] for x in out.split(", ")]
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    result = None
    for shard in range(shards):
        mine = items if shards == 1 else items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(shards)) == shard)
        index = Index([Item(r["item_id"], r["text"], run) for r in mine.orderBy("item_id", "text").toLocalIterator()], statistics=None if shards == 1 else lambda vocabulary: corpus_statistics(items, vocabulary))
        shared = spark.sparkContext.broadcast(index)

        def find(batches, shared=shared):
            index = shared.value
            for b in batches:
                ids = b.column(0)
                found: dict[tuple[int, int], tuple] = {}
                for lo, _, data, offs in K.slices(b.column(1)):
                    h, row = terms(data, offs)
                    for r, item, score, start, end in search(index, h, row, least):
                        it = index.items[item]
                        first, last = np.searchsorted(row, [r, r + 1])
                        passage = h[first + start : min(last, first + end)]
                        present = np.unique(runs(passage, min(run, len(it.question)))) if len(passage) >= min(run, len(it.question)) else passage[:0]
                        q = _covered(it.q_runs, present)
                        if len(it.answer):
                            present = np.unique(runs(passage, min(run, len(it.answer)))) if len(passage) >= min(run, len(it.answer)) else passage[:0]
                        a = _covered(it.a_runs, present)
                        if len(it.all) < min_terms and q < 1 or q < question or a < answer:
                            continue
                        key = (lo + r, item)
                        if key not in found or found[key] < (score, q, a):
                            found[key] = (score, q, a)
                if found:
                    keys = sorted(found)
                    yield pa.RecordBatch.from_arrays([ids.take(pa.array([k[0] for k in keys])), pa.array([index.items[k[1]].id for k in keys], pa.int64()), *[pa.array([found[k][c] for k in keys], pa.float64()) for c in range(3)]], names)

        part = rows.mapInArrow(find, out)
        result = part if result is None else result.unionByName(part)
    return result
