"""Language identification by averaged hashed subword embeddings and a linear softmax (operator 7).

A text's features are the byte 3-grams and 4-grams of its lower-cased letters (anything else is one
kind of gap), hashed into a table of embeddings; their average goes through a linear softmax.  Both are
trained by stochastic gradient descent in numpy on at most ``rows_per_lang`` labelled rows of each
language, chosen by a hash of the text; a fifth of them is held back to fit a temperature and the lowest
score at which accepted predictions are right ``accept`` of the time.  All texts are then scored whole.

Rules for odd input: null text, or text without any letter: ``und`` with score 0, rejected; without
labelled rows every text is ``und``; equal texts get equal results; other columns pass through.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from . import kernel as K

U = np.uint64
_GAP = np.where(K.LETTER, np.arange(256), 32).astype(np.uint32)


def grams(data: np.ndarray, offs: np.ndarray, buckets: int):
    """For n = 3 and 4: bucket of the gram at each byte; bucket ``buckets`` where none begins."""
    x = _GAP[K.fold_case(data)]
    n = len(x)
    left = np.repeat(offs[1:], np.diff(offs)) - np.arange(n)
    pad = np.concatenate([x, np.full(4, 32, np.uint32)])
    two = pad[:-1] << 8 | pad[1:]
    for size in (3, 4):
        key = (two[:n] << 16 | two[2 : n + 2]) if size == 4 else (two[:n] << 8 | pad[2 : n + 2])
        h = (key + np.uint32(size)) * np.uint32(2654435761)
        h ^= h >> np.uint32(15)
        h *= np.uint32(2246822519)
        h = (h >> np.uint32(7)) % np.uint32(buckets)
        h[(left < size) | ((two[:n] == 0x2020) & (two[1 : n + 1] == 0x2020))] = buckets
        yield h


def has_letter(data: np.ndarray, offs: np.ndarray) -> np.ndarray:
    ascii_letter = K.LETTER[data] & (data < 128)
    n = np.concatenate([[0], np.cumsum(ascii_letter)])
    some = n[offs[1:]] > n[offs[:-1]]
    for i in np.flatnonzero(~some & (offs[1:] > offs[:-1])):
        some[i] = any(c.isalpha() for c in data[offs[i] : offs[i + 1]].tobytes().decode("utf-8", "replace"))
    return some


def row_sums(values: np.ndarray, offs: np.ndarray) -> np.ndarray:
    out = np.zeros(len(offs) - 1)
    full = np.flatnonzero(offs[1:] > offs[:-1])
    if len(full):
        out[full] = np.add.reduceat(values, offs[full], dtype=np.float64)
    return out


class Model:
    def __init__(self, langs: list[str], embed: np.ndarray, weight: np.ndarray, bias: np.ndarray, temperature: float = 1.0, least: float = 0.0):
        self.langs, self.bias, self.temperature, self.least = langs, bias, temperature, least
        self.buckets = len(embed)
        self.table = np.concatenate([embed @ weight, np.zeros((1, len(langs)))]).astype(np.float32).T.copy()

    def logits(self, data: np.ndarray, offs: np.ndarray) -> np.ndarray:
        total, n = np.zeros((len(offs) - 1, len(self.langs))), np.zeros(len(offs) - 1)
        for g in grams(data, offs, self.buckets):
            n += row_sums(g < self.buckets, offs)
            for c in range(len(self.langs)):
                total[:, c] += row_sums(self.table[c][g], offs)
        return total / np.maximum(n, 1)[:, None] + self.bias

    def predict(self, data: np.ndarray, offs: np.ndarray) -> tuple[list[str], np.ndarray]:
        some = has_letter(data, offs)
        if not self.langs:
            return ["und"] * len(some), np.zeros(len(some))
        p = softmax(self.logits(data, offs) / self.temperature)
        best = p.argmax(1)
        return [self.langs[b] if s else "und" for b, s in zip(best, some, strict=True)], np.where(some, p.max(1), 0.0)


def softmax(z: np.ndarray) -> np.ndarray:
    e = np.exp(z - z.max(1, keepdims=True))
    return e / e.sum(1, keepdims=True)


def train(texts: list[str], langs: list[str], buckets: int = 1 << 16, dim: int = 16, epochs: int = 6, rate: float = 0.5, accept: float = 0.99, seed: int = 7) -> Model:
    names = sorted(set(langs))
    y = np.array([names.index(x) for x in langs])
    data, offs = K.column(pa.array(texts, pa.string()))
    bags = []
    for i in range(len(texts)):
        o = np.array([0, offs[i + 1] - offs[i]])
        ids = np.concatenate(list(grams(data[offs[i] : offs[i + 1]], o, buckets)))
        u, c = np.unique(ids[ids < buckets], return_counts=True)
        bags.append((u, c / max(1, c.sum())))
    rng = np.random.default_rng(seed)
    order = rng.permutation(len(texts))
    held, fit = order[: len(order) // 5], order[len(order) // 5 :]
    embed, weight, bias = rng.normal(0, 0.1, (buckets, dim)), rng.normal(0, 0.3, (dim, len(names))), np.zeros(len(names))
    for epoch in range(epochs):
        step = rate * (1 - epoch / epochs)
        for i in rng.permutation(fit):
            u, c = bags[i]
            h = c @ embed[u]
            g = softmax((h @ weight + bias)[None])[0]
            g[y[i]] -= 1
            back = weight @ g
            weight -= step * np.outer(h, g)
            bias -= 0.1 * step * g
            embed[u] -= step * 20 * np.outer(c, back)
    model = Model(names, embed, weight, bias)
    if len(held):
        z = np.array([bags[i][1] @ embed[bags[i][0]] @ weight + bias for i in held])
        loss = lambda t: -np.log(softmax(z / t)[np.arange(len(held)), y[held]] + 1e-12).mean()
        model.temperature = min(np.geomspace(0.05, 5, 60), key=loss)
        p = softmax(z / model.temperature)
        right, score = p.argmax(1) == y[held], p.max(1)
        o = np.argsort(-score)
        good = np.cumsum(right[o]) / np.arange(1, len(o) + 1) >= accept
        model.least = float(score[o][np.flatnonzero(good)[-1]]) if good.any() else 1.0
    return model


def sample_rows(labelled: DataFrame, by: str, each: int, text: str = "text") -> list:
    """About ``each`` rows of every value of ``by`` at most, chosen by a hash of the text; equal texts count once or not at all together."""
    counts = {r[by]: r["n"] for r in labelled.groupBy(by).agg(F.count(F.lit(1)).alias("n")).collect()}
    share = lambda v: min(1.0, each / counts[v])
    u = F.pmod(F.xxhash64(F.lit("sample"), text), F.lit(1 << 30)) / float(1 << 30)
    keep = None
    for v in sorted(counts, key=str):
        c = (F.col(by) == F.lit(v)) & (u < share(v))
        keep = c if keep is None else keep | c
    return labelled.where(keep).select(text, by).dropDuplicates().orderBy(F.xxhash64(text), text).collect() if counts else []


def language_id(docs: DataFrame, training: DataFrame, rows_per_lang: int = 1000, **options) -> DataFrame:
    """Every row of ``docs`` with lang_pred, score and rejected; ``training`` has text and lang."""
    rows = sample_rows(training.where("lang IS NOT NULL AND text IS NOT NULL").select("text", "lang"), "lang", rows_per_lang)
    model = train([r["text"] for r in rows], [r["lang"] for r in rows], **options) if rows else Model([], np.zeros((1, 1)), np.zeros((1, 0)), np.zeros(0))
    new = ("lang_pred", "score", "rejected")
    docs = docs.select(*[c for c in docs.columns if c not in new])

    def run(batches):
        at = docs_names.index("text")
        for b in batches:
            names, scores = [], [np.zeros(0)]
            for _, _, data, offs in K.slices(b.column(at)):
                p, s = model.predict(data, offs)
                names += p
                scores.append(s)
            s = np.concatenate(scores)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(names, pa.string()), pa.array(s), pa.array(s < max(model.least, 1e-9))], [*docs_names, *new])

    docs_names = docs.columns
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema)
    return docs.mapInArrow(run, f"{kinds}, lang_pred string, score double, rejected boolean")
