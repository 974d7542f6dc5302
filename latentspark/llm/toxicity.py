"""Toxic spans by a linear-chain conditional random field (operator 3).

Documents carry only a label for the whole text, so tokens are labelled first: in toxic documents, a
token is toxic if its word or one of its beginnings occurs in many more toxic than clean documents
(at odds that chance would give once in 10^4).  The field has two states and hashed features of each
token (word, beginnings, ending, neighbours).  Its forward-backward marginals give the offending
offsets (runs of tokens at 0.5 or more) and, through a two-feature logistic calibration fitted on
documents that the calibrated field has not seen, the score of the document.

Learning uses at most ``toxic_rows`` and ``clean_rows`` labelled documents, chosen by a hash of doc_id.

Rules for odd input: null, empty and wordless texts get the score of a document without toxic tokens
and no spans; without toxic and clean labelled rows every score is 0; equal texts get equal scores;
offsets count code points; other columns pass through.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from . import kernel as K
from .crf import Model

U = np.uint64
SIZE = 1 << 18
_WORD = K.LETTER | (np.arange(256) == 39)
BEGINNINGS = (4, 5, 6, 7, 8, 10)


def tokens(data: np.ndarray, offs: np.ndarray):
    """Starts, ends and row of the maximal runs of letters and apostrophes."""
    solid = np.where(_WORD[data], np.uint8(97), np.uint8(32))
    return K.words(solid, offs)


def features(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, row: np.ndarray) -> list[np.ndarray]:
    h = K.Spans(K.fold_case(data))
    size = ends - starts

    def hashed(kind: int, a: np.ndarray, b: np.ndarray, ok: np.ndarray | None = None) -> np.ndarray:
        f = (K.mix(h.hash(a, b) ^ U(kind * 0x9E3779B97F4A7C15 % 2**64)) % U(SIZE)).astype(np.int64)
        return f if ok is None else np.where(ok, f, SIZE)

    out = [hashed(1, starts, ends)]
    for k in BEGINNINGS:
        out.append(hashed(2, starts, np.minimum(starts + k, ends), size >= k))
    out.append(hashed(3, np.maximum(ends - 4, starts), ends, size >= 4))
    if len(starts):
        same = np.zeros(len(row), bool)
        same[1:] = row[1:] == row[:-1]
        back = np.maximum(np.arange(len(row)) - 1, 0)
        out.append(hashed(4, starts[back], ends[back], same))
        ahead = np.minimum(np.arange(len(row)) + 1, len(row) - 1)
        out.append(hashed(5, starts[ahead], ends[ahead], np.append(same[1:], False)))
    else:
        out += [np.zeros(0, np.int64)] * 2
    out.append(np.full(len(starts), int(K.mix(np.array([77], np.uint64))[0] % U(SIZE)), np.int64))
    return out


class Scorer:
    def __init__(self, field: Model | None, coef: np.ndarray):
        self.field, self.coef = field, coef

    def measures(self, p: np.ndarray, offs: np.ndarray) -> np.ndarray:
        """Of every document: 1, log-odds of its likeliest toxic token, log of 1 + expected toxic tokens."""
        x = np.zeros((len(offs) - 1, 3))
        x[:, 0] = 1
        x[:, 1] = -8
        full = np.flatnonzero(np.diff(offs) > 0)
        if len(full):
            q = np.clip(p[:, 1], 1e-6, 1 - 1e-6)
            x[full, 1] = np.clip(np.log(np.maximum.reduceat(q, offs[full]) / (1 - np.maximum.reduceat(q, offs[full]))), -8, 8)
            x[full, 2] = np.log1p(np.add.reduceat(np.where(q > 0.02, q, 0), offs[full]))
        return x

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(x @ self.coef, -30, 30)))


def fit(texts: list[str], toxic: np.ndarray, chunk: int = 128) -> Scorer:
    if not len(texts) or toxic.min() == toxic.max():
        return Scorer(None, np.array([-30.0, 0, 0]))
    docs = []
    seen = np.zeros((2, SIZE + 1))
    for i, text in enumerate(texts):
        data, offs = K.column(pa.array([text], pa.string()))
        starts, ends, row = tokens(data, offs)
        f = [x.astype(np.int32) for x in features(data, starts, ends, row)]
        docs.append(f)
        for k in range(1 + len(BEGINNINGS)):
            seen[int(toxic[i]), np.unique(f[k])] += 1
    n = np.array([(toxic == 0).sum(), (toxic == 1).sum()])
    odds = np.log10(n[1] / n.sum())
    clean, bad = seen
    seed = (bad * -odds >= 4) & (bad / n[1] >= 20 * clean / n[0])
    seed[SIZE] = False

    def batch(which: np.ndarray) -> Iterator:
        for a in range(0, len(which), chunk):
            part = [docs[i] for i in which[a : a + chunk]]
            lens = [len(d[0]) for d in part]
            f = [np.concatenate([d[k] for d in part]) for k in range(len(part[0]))]
            y = np.zeros(len(f[0]), np.int64)
            for k in range(1 + len(BEGINNINGS)):
                y |= seed[f[k]]
            y &= np.repeat(toxic[which[a : a + chunk]], lens)
            yield f, np.concatenate([[0], np.cumsum(lens)]), y

    class Batches:  # put together anew in each epoch, so that the features are held once
        def __init__(self, which: np.ndarray):
            self.which = which

        def __iter__(self) -> Iterator:
            return batch(self.which)

    order = np.random.default_rng(5).permutation(len(texts))
    half, rest = order[::2], order[1::2]
    trial = Model(SIZE, 2).fit(Batches(half))
    scorer = Scorer(trial, np.zeros(3))
    x = np.concatenate([scorer.measures(trial.marginals(f, o), o) for f, o, _ in Batches(rest)])
    y = toxic[rest]
    w = np.array([-1.0, 1.0, 0.0])
    for _ in range(60):  # Newton steps with a little shrinkage
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        g = x.T @ (y - p) - 0.5 * np.array([0, 1, 1]) * (w - np.array([0, 1, 0]))
        h = (x * (p * (1 - p))[:, None]).T @ x + np.diag([1e-3, 0.5, 0.5])
        w = w + np.clip(np.linalg.solve(h, g), -1, 1)
    w[1:] = np.maximum(w[1:], 0)
    return Scorer(Model(SIZE, 2).fit(Batches(order)), w)


def toxicity(docs: DataFrame, labelled: DataFrame, toxic_rows: int = 1500, clean_rows: int = 2000) -> DataFrame:
    """Every row of ``docs`` with score and spans; ``labelled`` has doc_id and toxic, for learning."""
    new = ("score", "spans")
    docs = docs.select(*[c for c in docs.columns if c not in new])
    lab = labelled.where("doc_id IS NOT NULL AND toxic IN (0, 1)").select("doc_id", F.col("toxic").cast("int").alias("toxic"))
    counts = {r["toxic"]: r["n"] for r in lab.groupBy("toxic").agg(F.count(F.lit(1)).alias("n")).collect()}
    u = F.pmod(F.xxhash64(F.lit("toxic"), "doc_id"), F.lit(1 << 30)) / float(1 << 30)
    share = F.when(F.col("toxic") == 1, toxic_rows / max(1, counts.get(1, 0))).otherwise(clean_rows / max(1, counts.get(0, 0)))
    chosen = lab.where(u < share).dropDuplicates(["doc_id"])  # about toxic_rows + clean_rows rows
    rows = docs.select("doc_id", F.col("text").cast("string").alias("text")).join(F.broadcast(chosen), "doc_id").orderBy("doc_id", "text").collect() if counts else []
    scorer = fit([r["text"] or "" for r in rows], np.array([r["toxic"] for r in rows]))
    names, at = docs.columns, docs.columns.index("text")
    span = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))

    def run(batches):
        for b in batches:
            scores, spans = [np.zeros(0)], []
            for lo, hi, data, offs in K.slices(b.column(at)):
                starts, ends, row = tokens(data, offs)
                per = K.per_row(row, hi - lo)
                p = scorer.field.marginals(features(data, starts, ends, row), per) if scorer.field else np.zeros((len(row), 2))
                scores.append(scorer.score(scorer.measures(p, per)))
                found = [[] for _ in range(hi - lo)]
                hit = np.flatnonzero(p[:, 1] >= 0.5)
                if len(hit):
                    points = K.code_points(data, offs)
                    cut = np.flatnonzero(np.concatenate([[True], (np.diff(hit) > 1) | (row[hit[1:]] != row[hit[:-1]])]))
                    for a, z in zip(hit[cut], hit[np.append(cut[1:], len(hit)) - 1], strict=True):
                        base = points[offs[row[a]]]
                        found[row[a]].append({"start": int(points[starts[a]] - base), "end": int(points[ends[z]] - base)})
                spans += found
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(np.concatenate(scores)), pa.array(spans, span)], [*names, *new])

    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema)
    return docs.mapInArrow(run, f"{kinds}, score double, spans array<struct<start: long, end: long>>")
