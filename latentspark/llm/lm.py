"""Language-model scores by online logistic context mixing (operator 8).

A text is coded bit by bit, as the stream of its lower-cased words with one end (how white space runs between words
is not coded):

* one bit tells whether a token is novel (seen at most once in training).  Its chance follows the share of novel tokens
  so far in the text, from the share of singletons in training;
* a token that is not novel is its hash, bit by bit.  Each of the first ``BITS`` bits (the cell) is predicted in four
  contexts: nothing, the token before, the two before, each from counts over all training documents, and the words of
  this text so far.  A bit without an alternative costs nothing.  The bits after the cell are predicted
  from the counts without context alone; their product is the token's share of its cell;
* a novel token is spelled, byte by byte and a bit at a time, with an end byte that no word holds.  The bits are
  predicted in hashed contexts of one, two and three bytes before, from counts over the distinct words of every chunk
  of training documents, and in one of two bytes before and this text's novel words so far.

At every bit a mixer adds the predictors' log-odds with weights chosen by a gate (the place of the bit and how well the
long contexts are known there).  Weights, the counts of the text's own contexts and an adaptive map from quantised
log-odds to how often the likelier bit came are updated after each token or byte, within the text; every text starts
from the same fixed weights, so what a text scores hangs on it and on the counts alone.  Texts of more than ``RUN``
tokens are coded in runs of that many, each of which adapts anew; contexts reach over the edge.  Many runs are coded
side by side.

The two chances of each bit add up to one, so -score * log2(10) is the length of a code of the token stream.

What is learned grows with the corpus: the counts of (context, cell) are keyed by the cell under a hash of the context
whose bits grow with the corpus, and come from the chunked counting service.  Sorted, the cells under a node stand
together, so a shard sums each node on a key's way down and answers with a byte for every bit: its log-odds in steps of a
half, and how well the node is known.

Rules for odd input: null is the empty text, which is one end token; without training documents every token is novel;
rows that repeat a doc_id each count; equal texts have equal scores; a row whose ``train`` is null is not learned from;
other columns are not kept; an empty table gives an empty result.
"""

from __future__ import annotations

import functools
import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from . import counts as C, kernel as K

U = np.uint64
BITS = 9
CELLS = 1 << BITS
START, END = U(0x1234567890ABCDEF), U(0xFEDCBA0987654321)
_SEED = [U(0x9E3779B97F4A7C15), U(0xC2B2AE3D27D4EB4F), U(0x165667B19E3779F9)]
RUN = 1024
LANES, ITEMS = 2048, 1 << 17  # side by side: lanes, and tokens or bytes of all of them
STAGES = 17
RATE, SPEED = 0.02, 0.02
LIMIT = 8.0
SPACE = 32
SPELL_SLOTS = (8, 12, 14)  # bits of the slots of one, two and three bytes before
SPELL_AT = np.cumsum([0, *(1 << b for b in SPELL_SLOTS)])
OWN_SLOTS = 11
ROWS = (1, BITS, BITS, 0)  # numbers that each family of keys is answered with
SMALL = 0.4
STEP, MOST = 0.5, 24  # log-odds travel in steps, as many to either side
_LOG = np.log(np.arange(1 << 16) + SMALL).astype(np.float32)


def token_spans(data: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Hashes of all tokens with ends, the row edges, and where each token's bytes start and end."""
    n = len(offs) - 1
    starts, ends, row = K.words(data, offs)
    per = K.per_row(row, n)
    out = np.full(len(starts) + n, END, np.uint64)
    at = np.arange(len(starts)) + row
    a, z = np.zeros((2, len(out)), np.int32 if len(data) < 1 << 31 else np.int64)
    out[at], a[at], z[at] = K.Spans(K.LOWER[data]).hash(starts, ends), starts, ends
    return out, per + np.arange(n + 1), a, z


def contexts(tokens: np.ndarray, edges: np.ndarray) -> list[np.ndarray]:
    """The 64-bit contexts of each token: the token before, the two before."""
    heads = edges[:-1]

    def before(step: int) -> np.ndarray:
        out = np.full(len(tokens), START, np.uint64)
        out[step:] = tokens[:-step]
        out[heads] = START
        if step == 2:
            out[heads[np.diff(edges) > 1] + 1] = START
        return out

    one = before(1)
    return [K.mix(one ^ _SEED[1]), K.mix(K.mix(one ^ _SEED[2]) + before(2))]


def cells(tokens: np.ndarray) -> np.ndarray:
    return K.mix(tokens + U(1)) >> U(64 - BITS)


def context_bits(corpus_bytes: int) -> int:
    """Bits of a context's hash: as many places as the corpus has bytes, so about one context in sixteen shares its counts."""
    return min(64 - BITS, max(8, int(corpus_bytes).bit_length()))


def path_keys(context: np.ndarray, cell: np.ndarray, width: int) -> np.ndarray:
    """The context's first ``width`` bits, then the cell, then zeros."""
    return context >> U(64 - width) << U(64 - width) | cell << U(64 - width - BITS)


def distinct(keys: np.ndarray, free: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys, ascending, and the place of each; the last ``free`` bits of every key are 0 and hold its index while sorting, if it fits."""
    if len(keys) >> free:
        return np.unique(keys, return_inverse=True)
    both = keys | np.arange(len(keys), dtype=np.uint64)
    both.sort()
    low = U((1 << free) - 1)
    order, keys = (both & low).astype(np.int64), both & ~low
    first = np.ones(len(keys), bool)
    first[1:] = keys[1:] != keys[:-1]
    place = np.empty(len(keys), np.int32)
    place[order] = np.cumsum(first, dtype=np.int32) - 1
    return keys[first], place


def path_counts(keys: np.ndarray, total: np.ndarray, width: int) -> np.ndarray:
    """(BITS + 1, n): for ascending distinct keys, the counts of the sibling at each bit, and last of the key itself."""
    out = np.zeros((BITS + 1, len(keys)), np.int64)
    out[BITS] = total
    top = keys >> U(64 - width) if width else np.zeros(len(keys), np.uint64)
    near = top[1:] == top[:-1]
    some = np.flatnonzero(np.append(near, False) | np.append(False, near))  # the others have no sibling on their way
    keys, own = keys[some], total[some]
    below = own
    for b in range(BITS - 1, -1, -1):
        node = keys >> U(64 - width - b) if width + b else np.zeros(len(keys), np.uint64)
        head = np.flatnonzero(np.append(True, node[1:] != node[:-1])) if len(node) else np.zeros(0, np.int64)
        here = np.repeat(np.add.reduceat(own, head), np.diff(np.append(head, len(keys)))) if len(node) else below
        out[b, some] = here - below
        below = here
    return out


def coded(paths: np.ndarray) -> np.ndarray:
    """(BITS, n) bytes for path counts of any size: log-odds of the own bit in steps of ``STEP``, and how well the node is known (0, 1 or 2).

    The sibling's log-odds are the same with the other sign, so chances add up.
    """
    own, other = np.cumsum(paths[:0:-1], axis=0)[::-1], paths[:-1]
    q = np.rint(np.clip((np.log(own + SMALL) - np.log(other + SMALL)) / STEP, -MOST, MOST)).astype(np.int64)
    total = own + other
    return ((q + MOST) * 3 + (total > 0) + (total > 3)).astype(np.uint8)


_ODDS = ((np.arange(256) // 3 - MOST) * STEP).astype(np.float32)
_KNOWN = (np.arange(256) % 3).astype(np.int8)


class Evidence:
    """Codes (n, BITS) of the ways to a chunk's keys of one family, from the replies."""

    def __init__(self, replies: pa.Table, family: int, keys: np.ndarray, bits: int):
        self.codes = np.full((len(keys), BITS), MOST * 3, np.uint8)
        edge = np.searchsorted(keys >> U(64 - bits), np.arange((1 << bits) + 1, dtype=np.uint64))
        for s, raw in zip(replies.column("shard").to_pylist(), replies.column("counts"), strict=True):
            if s >> bits == family:
                s &= (1 << bits) - 1
                a, z = edge[s], edge[s + 1]
                self.codes[a:z] = C.unpack_counts(raw.as_py(), int(z - a), BITS).T


# --- spelling ----------------------------------------------------------------------------------------


def letters(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The lower-cased bytes of the words one after another, each with its end byte, and where each begins."""
    size = ends - starts + 1
    edge = np.concatenate([[0], np.cumsum(size)])
    at = np.arange(edge[-1]) - np.repeat(edge[:-1] - starts, size)
    out = K.LOWER[data[np.minimum(at, max(0, len(data) - 1))]] if len(data) else np.zeros(edge[-1], np.uint8)
    out[edge[1:] - 1] = SPACE
    return out, edge


def spell_slots(text: np.ndarray, edge: np.ndarray) -> np.ndarray:
    """(3, n): the slot of each byte's contexts of one, two and three bytes before, none of which reaches out of the word."""
    nth = np.arange(len(text)) - np.repeat(edge[:-1], np.diff(edge))
    past = np.zeros(len(text), np.uint64)
    out = np.empty((len(SPELL_SLOTS), len(text)), np.int64)
    for k, bits in enumerate(SPELL_SLOTS):
        back = np.full(len(text), SPACE, np.uint64)
        back[k + 1 :] = text[: len(text) - k - 1]
        back[nth <= k] = SPACE
        past = past << U(8) | back
        out[k] = SPELL_AT[k] + (past if k == 0 else past * U(0x9E3779B97F4A7C15) >> U(64 - bits)).astype(np.int64)
    return out


def spell_keys(text: np.ndarray, edge: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct (slot, byte) of the words, in the first bits of a key, and their counts."""
    n = np.bincount((spell_slots(text, edge) << 8 | text).ravel(), minlength=int(SPELL_AT[-1]) << 8)
    some = np.flatnonzero(n)
    return some.astype(np.uint64) << U(SPELL_SHIFT), n[some]


SPELL_SHIFT = 64 - int(SPELL_AT[-1] << 8).bit_length()


# --- mixing ------------------------------------------------------------------------------------------


def start_weights(bits: int, gates: int) -> np.ndarray:
    """(4, bits, gates): where every text begins; the last predictor is the text's own.

    Fixed, not learned: the shorter context leads where the longer ones are not known, and gives way as they are.
    """
    w = np.empty((4, bits, gates), np.float32)
    long = np.arange(gates) % (3 if gates == 9 else 2) / (2 if gates == 9 else 1)  # how well the longest context is known, 0 to 1
    middle = np.arange(gates) // (3 if gates == 9 else 2) / (2 if gates == 9 else 1)
    w[0] = 0.9 - 0.4 * middle - 0.2 * long
    w[1] = 0.3 + 0.3 * middle - 0.2 * long
    w[2] = 0.3 + 0.3 * long
    w[3] = 0.25
    return w


def _straight() -> np.ndarray:
    """Chance of the likelier bit, less a half, by the size of the log-odds."""
    return (1 / (1 + np.exp(-np.linspace(0, LIMIT, STAGES))) - 0.5).astype(np.float32)


def mixed(start: np.ndarray, size: np.ndarray, fetch, weight: np.ndarray, nodes: int, n: int) -> np.ndarray:
    """ln chance of each of ``n`` items, which are tokens or bytes of 9 or 8 bits.

    Lane i codes items start[i] .. start[i] + size[i] - 1.  ``fetch(items)`` gives the corpus' log-odds of the own bits (a list
    of (items, bits)), the gates, and the places of the own bits in the lane's table of ``nodes`` counts (the other bit's is
    the place ^ 1).  A group of lanes is laid out step by step, so that every step reads its inputs in a row.
    """
    width, bits, gates = weight.shape
    out = np.zeros(n)
    order = np.argsort(-size, kind="stable")
    half, one = np.float32(0.5), np.float32(1)
    held, a = np.concatenate([[0], np.cumsum(size[order])]), 0
    while a < len(order) and size[order[a]]:
        z = max(a + 1, min(a + LANES, int(np.searchsorted(held, held[a] + ITEMS, "right")) - 1))
        mine, a = order[a:z], z
        at, left = start[mine], size[mine]
        m = len(mine)
        live = np.searchsorted(-left, -np.arange(int(left[0])), "left")  # lanes that still go on at each step
        step = np.concatenate([[0], np.cumsum(live)])
        lane = np.arange(step[-1]) - np.repeat(step[:-1], live)
        item = at[lane] + np.repeat(np.arange(len(live)), live)
        fixed, gate, place, sure = fetch(item)
        place += (lane * nodes)[:, None]
        at_w = (lane[:, None] * bits + np.arange(bits)) * gates + gate
        lane_m = (np.arange(m)[:, None] * bits + np.arange(bits)) * STAGES
        w = [np.tile(weight[k].ravel(), m) for k in range(width)]
        seen = np.zeros(m * nodes, np.uint16)
        curve = np.tile(_straight(), m * bits)
        chance = np.empty(place.shape, np.float32)
        for i, j in zip(step[:-1].tolist(), step[1:].tolist(), strict=True):
            here, to = place[i:j], at_w[i:j]
            got = seen.take(here)
            x = [f[i:j] for f in fixed]
            x.append(_LOG.take(got) - _LOG.take(seen.take(here ^ 1)))
            now = [v.take(to) for v in w]
            z = now[0] * x[0]
            for v, y in zip(now[1:], x[1:], strict=True):
                z += v * y
            np.clip(z, -LIMIT, LIMIT, out=z)
            p = np.exp(-z)
            p += one
            np.reciprocal(p, out=p)
            to_m = lane_m[: j - i] + (np.abs(z) * np.float32((STAGES - 1) / LIMIT) + half).astype(np.int64)
            c = curve.take(to_m)
            sign = np.sign(z) * half  # 0 where nothing speaks for either bit
            np.multiply(sign, 2 * c, out=chance[i:j])
            chance[i:j] += p
            miss = np.float32(RATE) * (one - p)
            for v, o, y in zip(w, now, x, strict=True):
                o += miss * y
                v[to] = o
            sign -= c
            sign *= np.float32(SPEED)
            sign += c
            curve[to_m] = sign
            got += np.uint16(1)
            seen[here] = got
        chance += half
        chance *= half
        if sure is not None:
            chance[sure] = 1
        out[item] = np.log(chance).sum(1, dtype=np.float64)
    return out


class Totals:
    """N, V, singletons, and the tokens of repeated types and of all types in each cell."""

    SIZE = 3 + 2 * CELLS

    def __init__(self, sums: np.ndarray | None = None):
        a = np.zeros(self.SIZE) if sums is None else sums
        self.n, self.v, self.once = (int(x) for x in a[:3])
        self.cell, self.every = a[3 : 3 + CELLS], a[3 + CELLS :]

    @staticmethod
    def stats(keys: np.ndarray, total: np.ndarray) -> np.ndarray:
        head = np.array([total.sum(), (total > 0).sum(), (total == 1).sum()], np.float64)
        of = cells(keys).astype(np.int64)
        return np.concatenate([head, np.bincount(of, weights=total * (total > 1), minlength=CELLS), np.bincount(of, weights=total, minlength=CELLS)])

    @property
    def novel(self) -> float:
        return min(0.999, max(1e-6, (self.once + 0.5) / (self.n + 1)))

    def odds(self) -> tuple[np.ndarray, np.ndarray]:
        """(CELLS, BITS): log-odds of the own bits without context; where no repeated type has the other bit."""
        every = np.arange(CELLS, dtype=np.uint64) << U(64 - BITS)
        paths = path_counts(every, self.every.astype(np.int64), 0)
        own = np.cumsum(paths[:0:-1], axis=0)[::-1]
        return (np.log(own + SMALL) - np.log(paths[:-1] + SMALL)).T.astype(np.float32), path_counts(every, self.cell.astype(np.int64), 0)[:BITS].T == 0


class Speller:
    """Log-odds of the bits of bytes from (slot, byte) counts."""

    def __init__(self, keys: np.ndarray, counts: np.ndarray):
        table = np.zeros((int(SPELL_AT[-1]), 512), np.float32)
        at = (keys >> U(SPELL_SHIFT)).astype(np.int64)
        table[at >> 8, 256 + (at & 255)] = counts
        for lo in (128, 64, 32, 16, 8, 4, 2, 1):
            table[:, lo : 2 * lo] = table[:, 2 * lo : 4 * lo : 2] + table[:, 2 * lo + 1 : 4 * lo : 2]
        self.log = np.log(table + np.float32(SMALL)).ravel()

    def prepare(self, text: np.ndarray, edge: np.ndarray):
        slots = spell_slots(text, edge)
        down = np.arange(7, -1, -1)
        bare = np.float32(2 * math.log(SMALL)) + np.float32(1e-3)

        def fetch(item):
            node = (text[item][:, None].astype(np.int64) | 256) >> down
            x, gate = [], 0
            for k in range(len(SPELL_SLOTS)):
                place = (slots[k][item] << 9)[:, None] + node
                a, b = self.log.take(place), self.log.take(place ^ 1)
                x.append(a - b)
                if k:
                    gate = 2 * gate + (a + b > bare)
            own = ((slots[1][item][:, None] * 512 + (node >> 1)).astype(np.uint64) * U(0xD6E8FEB86659FD93) >> U(64 - OWN_SLOTS)).astype(np.int64) << 1 | (node & 1)
            return x, gate, own, None

        return fetch


class Model:
    """What scoring needs beside the replies: totals, spelling counts and the weights at the start."""

    def __init__(self, totals: Totals, spell: tuple[np.ndarray, np.ndarray], word_weight: np.ndarray | None = None, spell_weight: np.ndarray | None = None):
        self.totals, self.spell = totals, spell
        self.word_weight = start_weights(BITS, 9) if word_weight is None else word_weight
        self.spell_weight = start_weights(8, 4) if spell_weight is None else spell_weight


_spellers: dict[int, Speller] = {}


def _speller(model: Model) -> Speller:
    if id(model) not in _spellers:
        _spellers.clear()
        _spellers[id(model)] = Speller(*model.spell)
    return _spellers[id(model)]


class Chunk:
    """The tokens of a chunk's texts."""

    def __init__(self, slices):
        self.parts = [(*token_spans(data, offs), data) for data, offs in slices]
        self.tokens = np.concatenate([np.zeros(0, np.uint64), *(p[0] for p in self.parts)])
        shift = np.cumsum([0, *(len(p[0]) for p in self.parts)])
        self.edges = np.concatenate([[0], *(p[1][1:] + s for p, s in zip(self.parts, shift, strict=False))]).astype(np.int64)
        self.bytes = np.concatenate([np.zeros(0, np.int64), *(np.diff(offs) for _, offs in slices)])

    @functools.cached_property
    def cell(self) -> np.ndarray:
        return cells(self.tokens).astype(np.uint16)

    @functools.cached_property
    def types(self) -> tuple[np.ndarray, np.ndarray]:
        """Distinct tokens, and of each token its place among them."""
        types, of = np.unique(self.tokens, return_inverse=True)
        return types, of.astype(np.int32)

    def ways(self, width: int) -> list[tuple[np.ndarray, np.ndarray]]:
        """Of both contexts: distinct path keys, and of each token its place among them."""
        return [distinct(path_keys(c, self.cell.astype(np.uint64), width), 64 - width - BITS) for c in contexts(self.tokens, self.edges)]

    def runs(self) -> np.ndarray:
        """The run of each token."""
        size = np.diff(self.edges)
        nth = np.arange(len(self.tokens)) - np.repeat(self.edges[:-1], size)
        new = (nth % RUN == 0).astype(np.int64)
        return np.cumsum(new) - 1


def token_chances(chunk: Chunk, count: np.ndarray, evidence: list[tuple[Evidence, np.ndarray]], model: Model) -> np.ndarray:
    """ln chance of each token, given the tokens before it in its text; ``count``: of each token in training; ``evidence``: of both contexts, and where each token stands in it."""
    t, edges, tokens = model.totals, chunk.edges, chunk.tokens
    n = np.diff(edges)
    novel = count <= 1
    before = np.concatenate([[0], np.cumsum(novel)])
    nth = np.arange(len(tokens)) - np.repeat(edges[:-1], n)
    so_far = before[:-1] - np.repeat(before[edges[:-1]], n)
    p = np.clip((24 * t.novel + so_far) / (24 + nth), 1e-6, 1 - 1e-6)
    out = np.where(novel, np.log(p), np.log1p(-p))
    run = chunk.runs()
    lanes = np.arange(int(run[-1]) + 2) if len(run) else np.zeros(1, np.int64)

    more = np.flatnonzero(~novel)
    if len(more):
        (bare, sure), ((one, at_one), (two, at_two)) = t.odds(), evidence
        cell, at_one, at_two = chunk.cell[more].astype(np.int64), at_one[more], at_two[more]
        down = np.arange(BITS - 1, -1, -1)

        def fetch(item):
            c, a, b = cell[item], at_one[item], at_two[item]
            x, y = one.codes[a], two.codes[b]
            return [bare[c], _ODDS[x], _ODDS[y]], _KNOWN[x] * np.int8(3) + _KNOWN[y], (c[:, None] | CELLS) >> down, sure[c]

        edge = np.searchsorted(run[more], lanes)
        out[more] += mixed(edge[:-1], np.diff(edge), fetch, model.word_weight, 2 * CELLS, len(more))
        out[more] += np.log(count[more] / t.cell[cell])

    text, sizes, owner, lo = [np.zeros(0, np.uint8)], [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], 0
    for part, _, a, z, data in chunk.parts:
        new = np.flatnonzero(novel[lo : lo + len(part)])
        bytes_, edge = letters(data, a[new], z[new])
        text.append(bytes_)
        sizes.append(np.diff(edge))
        owner.append(new + lo)
        lo += len(part)
    text, sizes, owner = np.concatenate(text), np.concatenate(sizes), np.concatenate(owner)
    if len(text):
        edge = np.concatenate([[0], np.cumsum(sizes)])
        lane = edge[np.searchsorted(run[owner], lanes)]
        bits = mixed(lane[:-1], np.diff(lane), _speller(model).prepare(text, edge), model.spell_weight, 2 << OWN_SLOTS, len(text))
        out[owner] += np.add.reduceat(bits, edge[:-1])
    return out


def score_chunk(chunk: Chunk, known: np.ndarray, evidence: list[tuple[Evidence, np.ndarray]], model: Model) -> tuple[np.ndarray, ...]:
    """Of each text: tokens, known tokens, log10 chance under the base and under the model."""
    t, edges, n, count = model.totals, chunk.edges, np.diff(chunk.edges), known[chunk.types[1]]
    out = token_chances(chunk, count, evidence, model)
    base = np.log10((count + 0.5) / (t.n + 0.5 * (t.v + 1)))
    return n, np.add.reduceat((count > 0).astype(np.int64), edges[:-1]), np.add.reduceat(base, edges[:-1]), np.add.reduceat(out, edges[:-1]) / math.log(10)


OUT = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double, bits_per_byte double"


def ask_words(number: int, chunk: Chunk, train: np.ndarray, bits: int) -> pa.Table:
    """The types of all tokens, counted in the rows of ``train``, and the spelling of the distinct words of these."""
    types, of = chunk.types
    use = np.repeat(train, np.diff(chunk.edges))
    out = C.request(number, types, np.bincount(of, weights=use, minlength=len(types)).astype(np.int64), bits)
    first = np.full(len(types), len(chunk.tokens))
    at = np.flatnonzero(use)
    first[of[at[::-1]]] = at[::-1]
    chosen = np.sort(first[first < len(chunk.tokens)])
    text, sizes, lo = [np.zeros(0, np.uint8)], [np.zeros(0, np.int64)], 0
    for part, _, a, z, data in chunk.parts:
        mine = chosen[(chosen >= lo) & (chosen < lo + len(part))] - lo
        bytes_, edge = letters(data, a[mine], z[mine])
        text.append(bytes_)
        sizes.append(np.diff(edge))
        lo += len(part)
    edge = np.concatenate([[0], np.cumsum(np.concatenate(sizes))]).astype(np.int64)
    return pa.concat_tables([out, C.request(number, *spell_keys(np.concatenate(text), edge), bits, 3)])


def ask_ways(number: int, chunk: Chunk, train: np.ndarray, bits: int, width: int) -> pa.Table:
    """The path keys of all tokens, counted in the rows of ``train``."""
    use = np.repeat(train, np.diff(chunk.edges))
    return pa.concat_tables([C.request(number, keys, np.bincount(at, weights=use, minlength=len(keys)).astype(np.int64), bits, k + 1) for k, (keys, at) in enumerate(chunk.ways(width))])


def shard_values(width: int):
    def values(family: int, keys: np.ndarray, total: np.ndarray):
        if family == 0:
            return total[None], [(-1, Totals.stats(keys, total).tobytes())]
        if family == 3:
            return None, [(-2, keys.tobytes() + total.astype(np.int64).tobytes())]
        return coded(path_counts(keys, total, width)), []

    return values


def _totals(spark: SparkSession, reports: DataFrame) -> Totals:
    """The shards' statistics, added up in the executors: as many rows as a shard has numbers."""

    def spread(batches):
        for b in batches:
            for raw in b.column(0):
                a = np.frombuffer(raw.as_py())
                yield pa.record_batch([pa.array(np.arange(len(a))), pa.array(a)], ["i", "x"])

    sums = reports.select("counts").mapInArrow(spread, "i long, x double").groupBy("i").agg(F.sum("x").alias("x")).toArrow()
    out = np.zeros(Totals.SIZE)
    out[sums.column("i").to_numpy()] = sums.column("x").to_numpy()
    return Totals(out)


def _spelling(reports: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """(slot, node) counts: at most as many as there are places, whatever the corpus."""
    raw = [np.frombuffer(r["counts"], np.uint64).reshape(2, -1) for r in reports.select("counts").toLocalIterator()]
    both = np.concatenate([np.zeros((2, 0), np.uint64), *raw], 1)
    return both[0], both[1].astype(np.int64)


def score_texts(docs: DataFrame, train: Column, chunk_bytes: int = 8 << 20, fan: int = C.FAN) -> DataFrame:
    """Scores of all rows of ``docs`` (doc_id, text), learning from the rows where ``train`` is true."""
    spark = docs.sparkSession
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"), F.coalesce(train, F.lit(False)).alias("train"))
    chunks, plan, size = C.chunked(rows, chunk_bytes, fan)
    bits, width = plan.bits, context_bits(size)
    read = lambda t: Chunk([(data, offs) for _, data, offs in C.text_slices(t)])
    train_of = lambda t: t.column("train").to_numpy()
    values = shard_values(width)
    # words first: what all texts need of them is one broadcast; the answers on contexts then go to the texts without a stop on disk
    words = K.materialise(C.serve(C.ask(chunks, lambda number, t: ask_words(number, read(t), train_of(t), bits)), plan, values, ROWS))
    K.release(spark)
    shared = spark.sparkContext.broadcast(Model(_totals(spark, words.where("chunk = -1")), _spelling(words.where("chunk = -2"))))
    ways = C.serve(C.ask(chunks, lambda number, t: ask_ways(number, read(t), train_of(t), bits, width)), plan, values, ROWS)

    def score(packed: pa.Table, replies: pa.Table) -> pa.Table:
        model, t = shared.value, C.unpack(packed.column("body")[0])
        chunk = read(t)
        known = C.answered(replies, chunk.types[0], bits)
        evidence = [(Evidence(replies, k + 1, keys, bits), place) for k, (keys, place) in enumerate(chunk.ways(width))]
        n, n_known, base, own = score_chunk(chunk, known, evidence, model)
        return pa.table({
            "doc_id": t.column("doc_id"), "held_out": pa.array(~t.column("train").to_numpy()), "n_tokens": pa.array(n), "n_known": pa.array(n_known),
            "train_tokens": pa.array(np.full(len(n), model.totals.n)), "base_score": pa.array(base), "score": pa.array(own), "bits_per_byte": pa.array(-own * math.log2(10) / np.maximum(1, chunk.bytes)),
        })

    replies = words.where("chunk >= 0").unionByName(ways)
    return chunks.groupBy("chunk").cogroup(replies.groupBy("chunk")).applyInArrow(score, OUT)
