import hashlib
import random
from collections import defaultdict

import numpy as np

from latentspark.llm import line_dedup as L

SPACE = " \t\n\x0b\x0c\r"
DOC = "doc_id long, text string, note string, n_lines string"


def by_hand(rows, min_chars, min_docs):
    key = lambda x: "".join(c.lower() if c.isascii() else c for c in x.strip(SPACE))
    seen, keeper = defaultdict(set), {}
    for i, text, *_ in rows:
        for k in {key(x) for x in (text or "").split("\n")}:
            if len(k) >= min_chars and i is not None:
                seen[k].add(i)
                keeper[k] = max(keeper.get(k, i), i)
    out = []
    for i, text, *_ in rows:
        lines = (text or "").split("\n")
        kept = [x for x in lines if not (len(seen.get(key(x), ())) >= min_docs and keeper[key(x)] != i)]
        out.append((i, "\n".join(kept), len(lines), len(lines) - len(kept)))
    return sorted(out, key=str)


def make(seed):
    rng = random.Random(seed)
    pool = ["Été " + "x" * n + rng.choice(["", "É", "ß"]) for n in range(1, 30)]
    rows = []
    for i in range(120):
        lines = [rng.choice(["", " ", "\t"]) + rng.choice(pool).swapcase() + rng.choice(["", " \r", "\x0c"]) for _ in range(rng.randint(0, 9))]
        rows.append((i if i % 17 else None, "\n".join(lines) if i % 13 else rng.choice([None, ""]), "n", "clash"))
    return rows + rows[5:7] + [(500, "\n".join(pool * 300), "long", "")]


def test_perfect_hash():
    keys = np.unique(np.random.default_rng(1).integers(0, 2**63, 5000).astype(np.uint64))
    h = L.PerfectHash(keys)
    assert sorted(h.index(keys)) == list(range(len(keys)))
    t = L.Table(keys, np.full(len(keys), 7), keys.astype(np.int64))
    found, keeper = t.probe(keys)
    assert found.all() and (keeper == keys.astype(np.int64)).all()
    assert not t.probe(keys + np.uint64(1))[0][~np.isin(keys + np.uint64(1), keys)].any()


def test_equals_plain_version_in_one_and_many_rounds(spark):
    rows = make(4)
    df = spark.createDataFrame(rows, DOC).repartition(3)
    want = by_hand(rows, 10, 4)
    for round_bytes in (1 << 20, 64):
        out = L.line_dedup(df, 10, 4, round_bytes)
        assert set(out.columns) == {"doc_id", "text", "note", "n_lines", "n_dropped", "kept_sha256"}
        got = out.collect()
        assert sorted(((r["doc_id"], r["text"], r["n_lines"], r["n_dropped"]) for r in got), key=str) == want
        assert all(r["kept_sha256"] == hashlib.sha256(r["text"].encode()).hexdigest() for r in got)


def test_empty(spark):
    assert L.line_dedup(spark.createDataFrame([], DOC)).count() == 0


def test_rows_of_one_document_count_once(spark):
    line = "a line that is long enough to count, wherever it stands"
    rows = [(1, line, "", "")] * 4 + [(2, line, "", "")]
    assert [r["n_dropped"] for r in L.line_dedup(spark.createDataFrame(rows, DOC)).collect()] == [0] * 5
    rows += [(i, line, "", "") for i in (3, 4, 5)]
    assert sorted((r["doc_id"], r["n_dropped"]) for r in L.line_dedup(spark.createDataFrame(rows, DOC)).collect()) == [(1, 1)] * 4 + [(2, 1), (3, 1), (4, 1), (5, 0)]
