"""Quality by weak labels (operator 4).

Overlapping heuristics vote good, bad or nothing on every document.  The votes of all documents are
counted by pattern (at most 3 ** heuristics patterns, whatever the input), and expectation-maximisation
over the counts estimates, for the two classes, each heuristic's chance of each vote and the share of
good documents.  The posterior of a document's pattern is its soft label; on at most ``fit_rows``
documents chosen by a hash of the text these labels train a linear scorer of hashed words and of
measures of the text, and the scorer then rates every document whole.

Rules for odd input: null and empty texts get the vote pattern and score of the empty text; equal texts
get equal results; an empty table gives an empty result; other columns pass through.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from . import kernel as K

U = np.uint64
SIZE = 1 << 16
HEURISTICS = ("letters", "odd_symbols", "word_length", "sentence_ends", "capitals", "variety", "repeated_lines", "length", "common_words")
_STOP = np.zeros(256, bool)
_STOP[[33, 46, 63]] = True
_ODD = np.zeros(256, bool)
_ODD[[ord(c) for c in "#$%&*+/<=>@[]\\^_`{|}~"]] = True
_DIGIT = np.zeros(256, bool)
_DIGIT[48:58] = True
_UPPER = np.zeros(256, bool)
_UPPER[65:91] = True
MEASURES = 10


def _count(mask: np.ndarray, offs: np.ndarray) -> np.ndarray:
    n = np.concatenate([[0], np.cumsum(mask)])
    return (n[offs[1:]] - n[offs[:-1]]).astype(np.float64)


def measures(data: np.ndarray, offs: np.ndarray):
    """Per text a row of measures, and its words' hashes with their rows."""
    n = len(offs) - 1
    size = np.maximum(np.diff(offs), 1).astype(np.float64)
    starts, ends, row = K.words(data, offs)
    h = K.Spans(K.fold_case(data)).hash(starts, ends)
    per = K.per_row(row, n)
    count = np.diff(per).astype(np.float64)
    words = np.maximum(count, 1)
    letters = _count(K.LETTER[data], offs)
    o = np.lexsort((h, row))
    new = np.ones(len(h), bool)
    new[1:] = (h[o][1:] != h[o][:-1]) | (row[o][1:] != row[o][:-1])
    distinct = np.bincount(row[o][new], minlength=n)
    last = data[ends - 1] if len(ends) else np.zeros(0, np.uint8)
    ended = np.bincount(row[_STOP[last]], minlength=n) if len(row) else np.zeros(n)
    lines = _count(data == 10, offs) + 1
    from .line_dedup import line_spans

    lrow, _, _, s, e = line_spans(data, offs)
    lh = K.Spans(K.LOWER[data]).hash(s, e)
    full = e > s
    lo = np.lexsort((lh[full], lrow[full]))
    a, b = lrow[full][lo], lh[full][lo]
    again = np.zeros(len(a), bool)
    again[1:] = (a[1:] == a[:-1]) & (b[1:] == b[:-1])
    repeated = np.bincount(a[again], minlength=n) / np.maximum(lines, 1)
    short = np.bincount(row[(ends - starts) <= 4], minlength=n) if len(row) else np.zeros(n)
    x = np.stack([
        letters / size, _count(_ODD[data], offs) / words, np.bincount(row, weights=ends - starts, minlength=n) / words if len(row) else np.zeros(n),
        ended / words, _count(_UPPER[data], offs) / np.maximum(letters, 1), distinct / words ** 0.9, repeated, np.log1p(count), short / words, _count(_DIGIT[data], offs) / size,
    ], 1)
    return x, h, row


def votes(x: np.ndarray) -> np.ndarray:
    """-1 bad, 0 nothing, 1 good for each text and heuristic; the cuts are everyday rules of thumb."""
    letters, odd, length, ends, capitals, variety, repeated, count, short, digits = x.T
    ladder = lambda v, bad, good: np.where(bad(v), -1, np.where(good(v), 1, 0))
    few = count < np.log1p(8)  # too few words for rates to tell
    v = np.stack([
        ladder(letters, lambda v: v < 0.65, lambda v: v > 0.76),
        ladder(odd, lambda v: v > 0.3, lambda v: v < 0.02),
        ladder(length, lambda v: (v > 12) | (v < 2.5), lambda v: (v > 3.2) & (v < 9)),
        ladder(ends, lambda v: (v < 0.01) | (v > 0.5), lambda v: (v > 0.03) & (v < 0.25)),
        ladder(capitals, lambda v: v > 0.3, lambda v: v < 0.1),
        ladder(variety, lambda v: v < 0.3, lambda v: v > 0.55),
        ladder(repeated, lambda v: v > 0.3, lambda v: v < 0.05),
        ladder(count, lambda v: v == 0, lambda v: v > np.log1p(60)),
        ladder(short, lambda v: (v < 0.1) | (v > 0.9), lambda v: (v > 0.3) & (v < 0.75)),
    ], 1).astype(np.int64)
    v[np.ix_(few, [2, 3, 4, 5, 6, 8])] = 0
    return v


def patterns(v: np.ndarray) -> np.ndarray:
    return ((v + 1) * 3 ** np.arange(v.shape[1])).sum(1)


def unpack(pattern: np.ndarray) -> np.ndarray:
    return pattern[:, None] // 3 ** np.arange(len(HEURISTICS)) % 3


class LabelModel:
    """Two classes, cast votes independent within a class, no vote tells nothing; class 1 is the one to which good votes belong."""

    def __init__(self, pattern: np.ndarray, count: np.ndarray, rounds: int = 200):
        v, w = unpack(pattern), count.astype(np.float64)
        k = v.shape[1]
        self.share = 0.8
        self.chance = np.empty((2, k, 3))  # each heuristic starts as right in four of five votes
        self.chance[1], self.chance[0] = [0.2, 1, 0.8], [0.8, 1, 0.2]
        self.rounds = 0
        before = -np.inf
        for self.rounds in range(1, rounds + 1):
            p, likelihood = self._expect(v)
            total = float((w * likelihood).sum())
            for c, q in ((1, p), (0, 1 - p)):
                bad, good = (((v == s) * (w * q)[:, None]).sum(0) + 1 for s in (0, 2))
                self.chance[c, :, 0], self.chance[c, :, 2] = bad / (bad + good), good / (bad + good)
            self.share = float(np.clip((w * p).sum() / max(w.sum(), 1e-9), 0.02, 0.98))
            if total - before < 1e-6 * max(1, abs(total)):
                break
            before = total
        if (self.chance[1, :, 2] - self.chance[0, :, 2]).sum() < 0:
            self.chance, self.share = self.chance[::-1].copy(), 1 - self.share

    def _expect(self, v: np.ndarray):
        logs = [np.log(s) + np.log(self.chance[c][np.arange(v.shape[1]), v]).sum(1) for c, s in ((0, 1 - self.share), (1, self.share))]
        top = np.maximum(*logs)
        total = top + np.log(np.exp(logs[0] - top) + np.exp(logs[1] - top))
        return np.exp(logs[1] - total), total

    def posterior(self, pattern: np.ndarray) -> np.ndarray:
        return self._expect(unpack(pattern))[0]

    def accuracy(self) -> dict[str, float]:
        """Chance that a vote, if cast, is right."""
        good, bad = self.share * self.chance[1], (1 - self.share) * self.chance[0]
        right, cast = good[:, 2] + bad[:, 0], good[:, 2] + good[:, 0] + bad[:, 2] + bad[:, 0]
        return dict(zip(HEURISTICS, (right / np.maximum(cast, 1e-12)).tolist(), strict=True))


class Linear:
    def __init__(self, mean: np.ndarray, spread: np.ndarray):
        self.mean, self.spread = mean, spread
        self.word, self.dense, self.bias = np.zeros(SIZE), np.zeros(MEASURES + len(HEURISTICS)), 0.0

    def inputs(self, x: np.ndarray) -> np.ndarray:
        return np.concatenate([np.clip((x - self.mean) / self.spread, -4, 4), votes(x)], 1)

    def logits(self, x: np.ndarray, h: np.ndarray, row: np.ndarray) -> np.ndarray:
        n = len(x)
        at = (h >> U(20)).astype(np.int64) % SIZE
        count = np.maximum(np.bincount(row, minlength=n), 1)
        return np.bincount(row, weights=self.word[at], minlength=n) / np.sqrt(count) + self.inputs(x) @ self.dense + self.bias

    def fit(self, texts: list[str], target: np.ndarray, epochs: int = 40, rate: float = 0.1, chunk: int = 256) -> Linear:
        parts = []
        for a in range(0, len(texts), chunk):
            x, h, row = measures(*K.column(pa.array(texts[a : a + chunk], pa.string())))
            parts.append((x, h, row, target[a : a + chunk]))
        g2 = [np.full(SIZE, 1e-8), np.full(len(self.dense), 1e-8), 1e-8]
        for _ in range(epochs):
            for x, h, row, y in parts:
                miss = (y - 1 / (1 + np.exp(-np.clip(self.logits(x, h, row), -30, 30)))) / len(y)
                count = np.sqrt(np.maximum(np.bincount(row, minlength=len(x)), 1))
                gw = np.bincount((h >> U(20)).astype(np.int64) % SIZE, weights=(miss / count)[row], minlength=SIZE) - 1e-5 * self.word
                gd = self.inputs(x).T @ miss - 1e-4 * self.dense
                gb = float(miss.sum())
                g2[0] += gw * gw
                g2[1] += gd * gd
                g2[2] += gb * gb
                self.word += 0.03 * rate * gw / np.sqrt(g2[0])
                self.dense += rate * gd / np.sqrt(g2[1])
                self.bias += rate * gb / np.sqrt(g2[2])
        return self


def weak_quality(docs: DataFrame, fit_rows: int = 4000, keep_at: float = 0.5) -> DataFrame:
    """Every row of ``docs`` with pattern, posterior, score and keep."""
    new = ("pattern", "posterior", "score", "keep")
    docs = docs.select(*[c for c in docs.columns if c not in new])

    def vote(batches):
        for b in batches:
            at = [patterns(votes(measures(data, offs)[0])) for _, _, data, offs in K.slices(b.column(0))]
            p, n = np.unique(np.concatenate([np.zeros(0, np.int64), *at]), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(p), pa.array(n)], ["pattern", "n"])

    text = docs.select(F.col("text").cast("string").alias("text"))
    counted = text.mapInArrow(vote, "pattern long, n long").groupBy("pattern").agg(F.sum("n").alias("n")).orderBy("pattern").collect()  # at most 3 ** 9 rows
    total = sum(r["n"] for r in counted)
    model = LabelModel(np.array([r["pattern"] for r in counted], np.int64), np.array([r["n"] for r in counted], np.int64))
    share = fit_rows / max(1, total)
    u = F.pmod(F.xxhash64(F.lit("quality"), "text"), F.lit(1 << 30)) / float(1 << 30)
    chosen = [r["text"] or "" for r in text.where(u < share).distinct().orderBy(F.xxhash64("text"), "text").collect()]
    x = np.concatenate([np.zeros((0, MEASURES)), *[measures(*K.column(pa.array(chosen[a : a + 256], pa.string())))[0] for a in range(0, len(chosen), 256)]])
    linear = Linear(x.mean(0) if len(x) else np.zeros(MEASURES), x.std(0) + 1e-6 if len(x) else np.ones(MEASURES))
    linear.fit(chosen, model.posterior(patterns(votes(x))) if len(x) else np.zeros(0))
    names, at = docs.columns, docs.columns.index("text")

    def run(batches):
        for b in batches:
            p, s = [np.zeros(0, np.int64)], [np.zeros(0)]
            for _, _, data, offs in K.slices(b.column(at)):
                x, h, row = measures(data, offs)
                p.append(patterns(votes(x)))
                s.append(1 / (1 + np.exp(-np.clip(linear.logits(x, h, row), -30, 30))))
            pattern, score = np.concatenate(p), np.concatenate(s)
            posterior = model.posterior(pattern) if len(pattern) else score
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(pattern), pa.array(posterior), pa.array(score), pa.array(score >= keep_at)], [*names, *new])

    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema)
    return docs.mapInArrow(run, f"{kinds}, pattern long, posterior double, score double, keep boolean")
