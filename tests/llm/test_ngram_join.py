import random

import pytest

from latentspark.llm import ngram_join as J

DOC = "doc_id long, text string, n_shingles string"


def by_hand(rows):
    sets = {}
    for i, text, *_ in rows:
        w = (text or "").encode().lower().split()
        sets[i] = {tuple(w)} if 0 < len(w) < 5 else {tuple(w[k : k + 5]) for k in range(len(w) - 4)}
    comp = {i: i for i in sets}
    ids = [i for i in sets if i is not None]
    edges = [(a, b) for a in ids for b in ids if a < b and sets[a] and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b])]
    for _ in ids:
        for a, b in edges:
            comp[a] = comp[b] = min(comp[a], comp[b])
    return sorted(((i, len(sets[i]), comp[i]) for i, *_ in rows), key=str)


def corpus(seed, n=220):
    rng = random.Random(seed)
    words = [f"w{i}É" for i in range(60)]
    base = [[rng.choice(words) for _ in range(rng.choice([1, 3, 5, 20, 60, 120]))] for _ in range(12)]
    hot = [rng.choice(words) for _ in range(30)]
    rows = []
    for i in range(n):
        w = list(rng.choice(base))
        for _ in range(rng.choice([0, 0, 1, 2, 4])):
            w[rng.randrange(len(w))] = rng.choice(words)
        if rng.random() < 0.3:
            w = w + hot
        rows.append((i, rng.choice([" ", "\n", "\t "]).join(x.upper() if rng.random() < 0.1 else x for x in w).replace("É".lower(), "É"), "x"))
    return rows + [(n, None, ""), (n + 1, "", ""), (n + 2, " \n ", ""), (None, rows[0][1], ""), (3, rows[3][1], "")]


@pytest.mark.parametrize("short, block", [(48, 256), (2, 4)])
def test_equals_plain_version(spark, short, block):
    rows = corpus(8)
    df = spark.createDataFrame(rows, DOC).repartition(5)
    out = J.near_classes(df, short=short, block=block, chunk_bytes=4000).collect()
    assert sorted(((r["doc_id"], r["n_shingles"], r["component_id"]) for r in out), key=str) == by_hand(rows)


def test_hot_group_of_different_near_copies(spark):
    rng = random.Random(3)
    base = [f"a{i}" for i in range(80)]
    rows = []
    for i in range(300):
        w = list(base)
        for _ in range(rng.randint(0, 4)):
            w[rng.randrange(80)] = f"z{rng.randrange(10**6)}"
        rows.append((i, " ".join(w), ""))
    out = J.near_classes(spark.createDataFrame(rows, DOC), short=8, block=32).collect()
    assert sorted(((r["doc_id"], r["n_shingles"], r["component_id"]) for r in out), key=str) == by_hand(rows)


def test_empty(spark):
    assert J.near_classes(spark.createDataFrame([], DOC)).count() == 0
