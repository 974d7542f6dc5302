import hashlib
import math
from collections import Counter

from pyspark.sql import functions as F

from latentspark.llm import mixing as M

DOC = "doc_id long, text string, source string, copy string"


def rows():
    out = [(i, "x" * (i % 50), f"s{i % 4}" if i % 9 else None, "clash") for i in range(300)]
    return [*out, (None, "abc", "s1", ""), (300, None, "empty", ""), out[7]]


def by_hand(data, alpha=0.7, budget=1.0, seed="mix"):
    mass = Counter()
    for _, t, s, _ in data:
        mass[s] += len(t or "")
    weight = {s: m**alpha for s, m in mass.items()}
    out = Counter()
    for i, _, s, _ in data:
        rate = budget if not mass[s] else weight[s] / sum(weight.values()) * budget * sum(mass.values()) / mass[s]
        u = int(hashlib.md5(f"{seed}:{'null' if i is None else i}".encode()).hexdigest()[:13], 16) / 2**52
        n, p = 0, math.exp(-rate)
        total = p
        while u >= total:
            n += 1
            p *= rate / n
            total += p
        if n:
            out[i, s] += n
    return out


def test_counts_with_broadcast_and_with_salts(spark):
    data = rows()
    df = spark.createDataFrame(data, DOC)
    want = by_hand(data)
    for bound in (100, 1):
        got = M.mix_sources(df, source_bound=bound, salts=4)
        assert set(got.columns) == {"doc_id", "text", "source", "copy", "n_copies", "shuffle_key"}
        assert Counter((r["doc_id"], r["source"]) for r in got.collect()) == want
    assert M.mix_sources(df.where("false")).count() == 0


def test_targets_set_the_mass(spark):
    df = spark.range(20000).select(F.col("id").alias("doc_id"), F.lit("ten chars!").alias("text"), F.concat(F.lit("s"), (F.col("id") % 10 == 0).cast("int")).alias("source"))
    n = {r["source"]: r["n"] for r in M.mix_sources(df, {"s0": 1.0, "s1": 1.0}).groupBy("source").agg(F.count(F.lit(1)).alias("n")).collect()}
    assert abs(n["s0"] / n["s1"] - 1) < 0.1
    assert M.mix_sources(df, {"s1": 1.0}).where("source = 's0'").count() == 0


def test_pipeline_stages_against_plain_versions(spark):
    import corpus_pipeline as P

    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    for name, stage in P.STAGES[:-1]:
        before = {r["doc_id"]: r for r in docs.collect()}
        out = stage(spark, docs, sf)
        assert out.columns == P.COLUMNS, name
        after = {r["doc_id"]: r for r in out.collect()}
        assert set(after) <= set(before)
        if name == "ngram_join":
            from tests.llm.test_ngram_join import by_hand as classes

            assert set(after) == {i for i, _, c in classes([(i, r["text"]) for i, r in before.items()]) if c == i}
        if name == "line_dedup":
            from tests.llm.test_line_dedup import by_hand as lines

            want = {i: t for i, t, _, _ in lines([(i, r["text"]) for i, r in before.items()], 40, 5)}
            assert {i: r["text"] for i, r in after.items()} == want and all(r["n_chars"] == len(r["text"]) for r in after.values())
        if name == "decontamination":
            items = [r["text"] for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
            assert {i for i, r in before.items() if any(t in r["text"] for t in items)} <= set(before) - set(after)
        docs = spark.createDataFrame(list(after.values()), docs.schema)
    mixed = P.mix(spark, docs, sf)
    assert {r["doc_id"] for r in mixed.collect()} <= set(after)
    assert P.run(spark, sf).count() == mixed.count()
