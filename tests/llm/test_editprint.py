import hashlib
import random

import numpy as np

from latentspark.llm import editprint as E

DOC = "doc_id long, text string"


def by_hand(text: str) -> str:
    n = E.RATE * len(text)
    if not n:
        return "0:"
    _, level, word = E._shared(n)
    pos, out = 0, ""
    for j in range(n):
        if level[j] >= E.level_of(n):
            out += "g" if pos >= len(text) else "%x" % (ord(text[pos]) * 2654435761 % 2**32 >> 28)
        if pos < len(text) and ((int(E._char_mix[ord(text[pos]) % 4096]) ^ int(word[j]) % 2**32) * 0x9E3779B1) >> 31 & 1:
            pos += 1
    return f"{n}:{out}"


def texts(rng, n):
    return ["".join(rng.choice("abc défgñ \n") for _ in range(rng.choice([0, 1, 2, 3, 30, 700, 2500]))) for _ in range(n)]


def test_walks_equal_the_plain_walk():
    t = texts(random.Random(1), 60)
    assert E.fingerprints([x.encode() for x in t]) == [by_hand(x) for x in t]


def test_query_rows(spark):
    rng = random.Random(2)
    rows = [(i * 3 % 101, x) for i, x in enumerate([*texts(rng, 70), None, "", "same", "same"])]
    out = {r["doc_id"]: r for r in E.edit_fingerprints(spark.createDataFrame(rows, DOC), parts=5).collect()}
    order = sorted(dict(rows), reverse=True)
    assert sorted(out) == sorted(order)
    text = {k: v or "" for k, v in rows}
    for i, k in enumerate(order):
        own, other = text[k], text[order[(i + 1) % len(order)]]
        edited = own[: len(own) - len(own) // 3] + other[: len(own) // 3]
        assert out[k]["n_chars"] == len(own)
        assert out[k]["edited_sha256"] == hashlib.sha256(edited.encode()).hexdigest()
        assert out[k]["fingerprint"] == by_hand(own)
        assert out[k]["edited_fingerprint"] == by_hand(edited)
        assert out[k]["near_next"] == E.likeness(by_hand(own), by_hand(other))


def test_likeness_follows_edits():
    rng = random.Random(3)
    base = "".join(rng.choice("abcdefghij klmnop ") for _ in range(3000))
    score = []
    for edits in (0, 5, 40, 300):
        t = list(base)
        for _ in range(edits):
            t[rng.randrange(len(t))] = rng.choice("xyz")
        score.append(E.likeness(by_hand(base), by_hand("".join(t))))
    assert score[0] == 1 and score == sorted(score, reverse=True) and score[1] > 0.9
    other = "".join(rng.choice("abcdefghij klmnop ") for _ in range(3000))
    assert E.likeness(by_hand(base), by_hand(other)) < 0.1


def test_odd_tables(spark):
    assert E.edit_fingerprints(spark.createDataFrame([], DOC)).count() == 0
    one = E.edit_fingerprints(spark.createDataFrame([(None, "abcdef")], DOC)).collect()
    assert len(one) == 1 and one[0]["near_next"] == 1.0
    twice = E.edit_fingerprints(spark.createDataFrame([(1, "abcdef"), (1, "abcdef")], DOC)).collect()
    assert len(twice) == 2 and np.isclose([r["near_next"] for r in twice], 1).all()


def test_near_pairs_find_copies(spark):
    rng = random.Random(5)
    rows, planted = [], []
    for g in range(60):
        base = "".join(rng.choice("abcdefghij klmnop ") for _ in range(rng.randint(300, 1500)))
        rows.append((2 * g, base))
        t = list(base)
        for _ in range(len(t) // 100):
            t[rng.randrange(len(t))] = rng.choice("xyz")
        rows.append((2 * g + 1, "".join(t)))
        planted.append((2 * g, 2 * g + 1))
    rows.append((500, rows[0][1]))
    found = {(r["a"], r["b"]): r["likeness"] for r in E.near_pairs(spark.createDataFrame(rows, DOC), 0.3).collect()}
    assert found[0, 500] == 1.0
    assert sum(p in found for p in planted) / len(planted) >= 0.9
    assert all(b - a == 1 or (a, b) == (0, 500) or b == 500 or a // 2 == b // 2 for a, b in found)


def test_near_pairs_in_crowded_buckets_equal_brute_force(spark):
    """Texts of a hot source share a long header, so its bands hold them all; copies must still meet."""
    rng = random.Random(12)
    some = lambda n: "".join(rng.choice("abcdefghij klmnop ") for _ in range(n))
    header, rows = some(500), []
    for g in range(40):
        body = list(some(700))
        rows.append((2 * g, header + "".join(body)))
        for _ in range(7):
            body[rng.randrange(len(body))] = rng.choice("xyz")
        rows.append((2 * g + 1, header + "".join(body)))
    prints = [by_hand(t) for _, t in rows]
    keys = [set(E.bands(p)) for p in prints]
    one = [i for i, p in enumerate(prints) if prints.index(p) == i]  # the smallest row stands for an equal fingerprint
    near = {(a, b): E.likeness(prints[a], prints[b]) for a in one for b in one if a < b}
    near |= {(prints.index(p), i): 1.0 for i, p in enumerate(prints) if prints.index(p) != i}
    for least in (0.3, 0.5):
        found = {(r["a"], r["b"]): r["likeness"] for r in E.near_pairs(spark.createDataFrame(rows, DOC), least, block=16).collect()}
        assert found == {k: x for k, x in near.items() if x >= least and keys[k[0]] & keys[k[1]]}
        assert len(found) >= 0.95 * sum(x >= least for x in near.values())


def test_query_of_near_pairs_finds_what_all_pairs_hold(spark):
    from latentspark.llm.queries import queries

    sf = "/root/testdata/sf0.001"
    rows = sorted((r["doc_id"], (r["text"] or "").encode()) for r in spark.read.parquet(f"{sf}/documents.parquet").collect())
    first = {}
    for (i, _), p in zip(rows, E.fingerprints([t for _, t in rows]), strict=True):
        first.setdefault(p, []).append(i)
    one = sorted((ids[0], p) for p, ids in first.items())
    want = {(ids[0], i) for ids in first.values() for i in ids[1:]}
    want |= {(i, j) for n, (i, p) in enumerate(one) for j, q in one[n + 1 :] if E.likeness(p, q) >= 0.5}
    got = {(r["a"], r["b"]) for r in queries()["edit_near_pairs"](spark, sf).collect()}
    assert got <= want and len(got) >= 0.9 * len(want)
