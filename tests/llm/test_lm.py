"""Counting service and language model against plain versions."""

import math
import random
from collections import Counter

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import pytest
from pyspark.sql import functions as F

from latentspark.llm import counts as C, lm

U = np.uint64


@pytest.mark.parametrize("n_chunks, fan", [(4, 256), (37, 4)])
def test_counting_service_equals_counter(spark, n_chunks, fan):
    """Direct and through nodes, with counts over 2 ** 32."""
    rng = np.random.default_rng(3)
    chunks = [np.unique(rng.integers(0, 2**63, 300).astype(U) >> U(54) << U(55)) for _ in range(n_chunks)]
    counts = [rng.integers(0, 9, len(c)) * rng.choice([1, 100, 2**33], len(c)) for c in chunks]
    want = Counter()
    for k, n in zip(chunks, counts, strict=True):
        want.update(dict(zip(k.tolist(), n.tolist(), strict=True)))
    p = C.plan(n_chunks, fan)
    assert bool(p.more) == (n_chunks > fan)
    asked = pa.concat_tables([C.request(i, k, n, p.bits) for i, (k, n) in enumerate(zip(chunks, counts, strict=True))])
    got = C.serve(spark.createDataFrame(asked.to_pandas(), C.REQUEST), p, C.totals_only).toArrow()
    for i, k in enumerate(chunks):
        assert C.answered(got.filter(pc.equal(got["chunk"], i)), k, p.bits).tolist() == [want[x] for x in k.tolist()]


def test_messages_grow_with_power_three_halves():
    """What chunks send and what nodes pass on, for plans of any size."""
    sent = lambda n: n * (1 << C.plan(n).bits) + (-(-n // C.plan(n).group) << C.plan(n).all_bits)
    for n in (1 << 10, 1 << 14, 1 << 20, 5_000_000):
        assert sent(n) <= 6 * n**1.5 and sent(2 * n) <= 3.1 * sent(n)


WORDS = [f"w{i}" for i in range(50)] + ["É", "x,"]


def corpus():
    rng = random.Random(4)
    text = lambda i: " ".join(rng.choice(WORDS[: 5 + i % 40]) if rng.random() < 0.97 else f"new{rng.randrange(30)}" for _ in range(rng.randint(0, 60)))
    return [(i, text(i).upper()) for i in range(150)] + [(500, None), (501, ""), (502, "new words here"), (503, " ".join(rng.choice(WORDS) for _ in range(lm.RUN + 300))), (None, "w1 w2 unseen"), (3, "w1 w1")]


def cell_of(word):
    data = np.frombuffer(word, np.uint8)
    h = lm.token_spans(data, np.array([0, len(data)]))[0][0] if word else lm.END
    return int(lm.cells(np.array([h], U))[0])


def stepped(a, o):
    """Log-odds as they travel."""
    x = (math.log(a + lm.SMALL) - math.log(o + lm.SMALL)) / lm.STEP
    return float(np.rint(max(-lm.MOST, min(lm.MOST, x)))) * lm.STEP


def sigmoid(x):
    return 1 / (1 + math.exp(-x))


class Coder:
    def __init__(self, bits, gates):
        self.w = lm.start_weights(bits, gates).astype(float)
        self.curve = np.tile(lm._straight().astype(float), (bits, 1))

    def cost(self, b, gate, pairs, steps=()):
        x = [stepped(a, o) if i in steps else math.log(a + lm.SMALL) - math.log(o + lm.SMALL) for i, (a, o) in enumerate(pairs)]
        w = self.w[:, b, gate]
        z = max(-lm.LIMIT, min(lm.LIMIT, sum(a * c for a, c in zip(w, x, strict=True))))
        p = sigmoid(z)
        at = int(abs(z) * (lm.STAGES - 1) / lm.LIMIT + 0.5)
        right = int(z > 0) - int(z < 0)
        chance = 0.5 * (p + 0.5 + right * self.curve[b, at])
        self.w[:, b, gate] += lm.RATE * (1 - p) * np.array(x)
        self.curve[b, at] += lm.SPEED * (right * 0.5 - self.curve[b, at])
        return math.log(chance)


def way(value, bits):
    """(node above, node) of each bit."""
    full = (1 << bits) | value
    return [(full >> (bits - b), full >> (bits - b - 1)) for b in range(bits)]


def by_hand(rows, chunk_of):
    tokens = [[w.lower() for w in (t or "").encode().split()] + [b""] for _, t in rows]
    train = [i is not None and i % 5 != 1 for i, _ in rows]
    c = Counter(w for ws, use in zip(tokens, train, strict=True) for w in ws if use)
    cell = {w: cell_of(w) for ws in tokens for w in ws}
    seen = Counter()  # (context, node)
    for ws, use in zip(tokens, train, strict=True):
        for i, w in enumerate(ws if use else []):
            for k in (0, 1, 2):
                past = tuple(([None] * 2 + ws[:i])[-k:]) if k else ()
                seen.update((k, past, n) for _, n in way(cell[w], lm.BITS))
    slots = lambda word: lm.spell_slots(np.frombuffer(word + b" ", np.uint8), np.array([0, len(word) + 1]))
    spelled = Counter()
    for chunk in set(chunk_of):
        for word in {w for ws, use, k in zip(tokens, train, chunk_of, strict=True) if use and k == chunk for w in ws}:
            for s, byte in zip(slots(word).T, word + b" ", strict=True):
                spelled.update((int(x), n) for x in s for _, n in way(byte, 8))
    mass, repeated = Counter(), Counter()
    for w, n in c.items():
        if n > 1:
            mass[cell[w]] += n
            repeated.update(x for _, x in way(cell[w], lm.BITS))
    n_all, once = sum(c.values()), sum(n == 1 for n in c.values())
    first = min(0.999, max(1e-6, (once + 0.5) / (n_all + 1)))
    out = []
    for ws in tokens:
        total, new = 0.0, 0
        for i, w in enumerate(ws):
            if i % lm.RUN == 0:
                word, letter, own, mine = Coder(lm.BITS, 9), Coder(8, 4), Counter(), Counter()
            p = min(1 - 1e-6, max(1e-6, (24 * first + new) / (24 + i)))
            if c[w] > 1:
                total += math.log1p(-p) + math.log(c[w] / mass[cell[w]])
                path = way(cell[w], lm.BITS)
                for b, (_, n) in enumerate(path):
                    pairs = []
                    for k in (0, 1, 2):
                        past = tuple(([None] * 2 + ws[:i])[-k:]) if k else ()
                        pairs.append((seen[k, past, n], seen[k, past, n ^ 1]))
                    level = [(a + o > 0) + (a + o > 3) for a, o in pairs]
                    cost = word.cost(b, 3 * level[1] + level[2], [*pairs, (own[n], own[n ^ 1])], (1, 2))
                    total += cost if repeated[n ^ 1] else 0
                own.update(n for _, n in path)
            else:
                new += 1
                total += math.log(p)
                for s, byte in zip(slots(w).T, w + b" ", strict=True):
                    for b, (above, n) in enumerate(way(byte, 8)):
                        pairs = [(spelled[int(x), n], spelled[int(x), n ^ 1]) for x in s]
                        h = int(U((int(s[1]) * 512 + above) * 0xD6E8FEB86659FD93 % 2**64) >> U(64 - lm.OWN_SLOTS))
                        gate = 2 * (sum(pairs[1]) > 0) + (sum(pairs[2]) > 0)
                        total += letter.cost(b, gate, [*pairs, (mine[h, n & 1], mine[h, 1 - (n & 1)])])
                    for above, n in way(byte, 8):
                        mine[int(U((int(s[1]) * 512 + above) * 0xD6E8FEB86659FD93 % 2**64) >> U(64 - lm.OWN_SLOTS)), n & 1] += 1
        out.append(total / math.log(10))
    return tokens, c, out


@pytest.mark.parametrize("fan", [256, 2])
def test_scores_equal_the_plain_coder(spark, fan, monkeypatch):
    monkeypatch.setattr(lm, "context_bits", lambda n: 64 - lm.BITS)  # no two contexts share counts
    chunked, chunk = C.chunked, {}

    def watched(*a):
        out = chunked(*a)
        for r in out[0].toArrow().to_pylist():
            chunk.update({(i, t): r["chunk"] for i, t, _ in zip(*C.unpack(pa.scalar(r["body"], pa.binary())).to_pydict().values(), strict=True)})
        return out

    monkeypatch.setattr(C, "chunked", watched)
    rows = corpus()
    frame = spark.createDataFrame([(i, t, "x") for i, t in rows], "doc_id long, text string, score string")
    out = sorted(lm.score_texts(frame.repartition(3), F.col("doc_id") % 5 != 1, chunk_bytes=3000, fan=fan).collect(), key=lambda r: (str(r["doc_id"]), r["n_tokens"]))
    assert len(set(chunk.values())) > 5
    tokens, c, want = by_hand(rows, [chunk[i, t or ""] for i, t in rows])
    n, v = sum(c.values()), len(c)
    plain = sorted(zip(rows, tokens, want, strict=True), key=lambda x: (str(x[0][0]), len(x[1])))
    assert len(out) == len(rows)
    for r, ((i, t), ws, score) in zip(out, plain, strict=True):
        assert (r["doc_id"], r["n_tokens"], r["n_known"], r["train_tokens"]) == (i, len(ws), sum(c[w] > 0 for w in ws), n)
        assert r["held_out"] == (i is None or i % 5 == 1)  # not learned from
        assert np.isclose(r["base_score"], sum(math.log10((c[w] + 0.5) / (n + 0.5 * (v + 1))) for w in ws))
        assert np.isclose(r["score"], score, rtol=2e-3, atol=1e-3)
        assert np.isclose(r["bits_per_byte"], -r["score"] * math.log2(10) / max(1, len((t or "").encode())))


def asks(number, chunk, train, width):
    return pa.concat_tables([lm.ask_words(number, chunk, train, 1), lm.ask_ways(number, chunk, train, 1, width)])


def small_model(rng):
    words = [f"t{i}" for i in range(30)]
    texts = [" ".join(rng.choice(words, 12)) for _ in range(60)]
    width = lm.context_bits(1 << 20)
    slices = lambda ts: [(np.frombuffer("".join(ts).encode(), np.uint8), np.concatenate([[0], np.cumsum([len(t) for t in ts])]))]
    chunk = lm.Chunk(slices(texts))
    asked = asks(0, chunk, np.ones(len(texts), bool), width)
    run = C.answer(lm.shard_values(width), 1)
    replies = pa.concat_tables([run(asked.filter(pc.equal(asked["shard"], s))) for s in sorted(set(asked["shard"].to_pylist()))])
    report = lambda k: [r.as_py() for r in replies.filter(pc.equal(replies["chunk"], k))["counts"]]
    both = np.concatenate([np.frombuffer(r, U).reshape(2, -1) for r in report(-2)], 1)
    model = lm.Model(lm.Totals(sum(np.frombuffer(r) for r in report(-1))), (both[0], both[1].astype(np.int64)))
    return words, chunk, replies, model, width, slices


def test_chances_of_one_step_add_up():
    """Over all repeated types, given the same past, to the chance that the token is not novel."""
    words, chunk, replies, model, width, slices = small_model(np.random.default_rng(6))
    count = C.answered(replies.filter(pc.equal(replies["chunk"], 0)), chunk.types[0], 1)
    assert (count > 1).all()
    total = 0.0
    for w in [*words, None]:
        probe = lm.Chunk(slices([f"t3 t5 {w}" if w else "t3 t5"]))
        run = C.answer(lm.shard_values(width), 1)
        asked = pa.concat_tables([asks(0, chunk, np.ones(60, bool), width), asks(1, probe, np.zeros(1, bool), width)])
        got = pa.concat_tables([run(asked.filter(pc.equal(asked["shard"], s))) for s in sorted(set(asked["shard"].to_pylist())) if s >> 1 < 3])
        got = got.filter(pc.equal(got["chunk"], 1))
        count = C.answered(got, probe.types[0], 1)[probe.types[1]]
        ln = lm.token_chances(probe, count, [(lm.Evidence(got, k + 1, keys, 1), place) for k, (keys, place) in enumerate(probe.ways(width))], model)
        total += math.exp(ln[2])
    p_novel = 24 * model.totals.novel / 26
    assert abs(total - (1 - p_novel)) < 1e-4


def test_chances_of_a_byte_add_up():
    *_, model, _, _ = small_model(np.random.default_rng(7))
    speller = lm.Speller(*model.spell)
    total = 0.0
    for byte in range(256):
        text = np.array([116, 51, 32, 116, byte], np.uint8)
        total += math.exp(lm.mixed(np.array([0]), np.array([5]), speller.prepare(text, np.array([0, 3, 5])), model.spell_weight, 2 << lm.OWN_SLOTS, 5)[4])
    assert abs(total - 1) < 1e-4


def test_context_counts_grow_with_the_corpus(spark):
    """Fixed pairs among much noise stay sure."""
    rng = np.random.default_rng(8)
    noise = [(i, " ".join(f"w{x}" for x in rng.integers(0, 20000, 100))) for i in range(0, 12000, 2)]
    pairs = " ".join(f"a{j} b{j}" for j in range(40))
    rows = [*noise, *((20000 + 2 * i, " ".join(f"a{j} b{j}" for j in rng.permutation(40))) for i in range(30)), (99999, pairs)]
    r = lm.score_texts(spark.createDataFrame(rows, "doc_id long, text string"), F.col("doc_id") % 2 == 0, chunk_bytes=1 << 20).where("doc_id = 99999").first()
    assert r["score"] - r["base_score"] > 60


def test_no_rows_no_training(spark):
    empty = spark.createDataFrame([], "doc_id long, text string")
    assert lm.score_texts(empty, F.lit(True)).count() == 0
    out = lm.score_texts(spark.createDataFrame([(1, "a b"), (2, None), (2, None)], "doc_id long, text string"), F.lit(False)).collect()
    assert len(out) == 3 and all(r["train_tokens"] == 0 and r["n_known"] == 0 and r["score"] < 0 for r in out)
