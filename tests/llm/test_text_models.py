"""Toxicity, language, quality, language model, pages, benchmark search: plain versions and held-out accuracy."""

import itertools
import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from latentspark.llm import crf, decontaminate as D, html_text as X, langid as I, quality as Q, toxicity as T

DOC = "doc_id long, text string, score string"
SF = "/root/testdata/sf0.01"


# --- field ---------------------------------------------------------------------------------------


@pytest.mark.parametrize("n", [1, 3, 5])
def test_marginals_and_viterbi_equal_enumeration(n):
    rng = np.random.default_rng(n)
    emit, trans = rng.normal(size=(n, 1)), rng.normal(size=(2, 2))
    score = {}
    for path in itertools.product((0, 1), repeat=n):
        last, s = 0, 0.0
        for i, y in enumerate(path):
            s += trans[last, y] + (emit[i, 0] if y else 0)
            last = y
        score[path] = s
    total = sum(math.exp(s) for s in score.values())
    p = crf.marginals(emit, trans, np.array([0, n]))
    for i in range(n):
        assert np.isclose(p[i, 1], sum(math.exp(s) for y, s in score.items() if y[i]) / total)
    assert tuple(crf.viterbi(emit, trans, np.array([0, n]))) == max(score, key=score.get)


def test_segments_do_not_change_marginals():
    rng = np.random.default_rng(2)
    offs = np.array([0, 0, 1, 200, 201, 505])
    emit, trans = rng.normal(size=(505, 1)), rng.normal(size=(2, 2))
    p = crf.marginals(emit, trans, offs)
    for a, z in zip(offs, offs[1:], strict=False):
        if z > a:
            assert np.allclose(p[a:z], crf.marginals(emit[a:z], trans, np.array([0, z - a])))
            alpha = np.array([1.0, 0.0])
            for e in emit[a:z, 0]:
                alpha = (alpha @ np.exp(trans)) * np.array([1, math.exp(e)])
                alpha /= alpha.sum()
            assert np.allclose(p[z - 1], alpha)


def test_toxicity_on_held_out_rows_and_odd_rows(spark):
    docs, labels = spark.read.parquet(f"{SF}/documents.parquet"), spark.read.parquet(f"{SF}/labels.parquet")
    odd = spark.createDataFrame([(10**6, None, "x"), (10**6 + 1, "", "x"), (None, "... 123", "x"), (10**6 + 2, "you idiot! " * 3, "x")], DOC)
    out = T.toxicity(docs.select("doc_id", "text", F.lit("clash").alias("score")).unionByName(odd), labels.where("doc_id % 3 <> 1")).collect()
    truth = {r["doc_id"]: r["toxic"] for r in labels.collect()}
    held = [(r["score"], truth[r["doc_id"]]) for r in out if r["doc_id"] in truth and r["doc_id"] % 3 == 1]
    assert np.mean([(s >= 0.5) == (t == 1) for s, t in held]) > 0.93
    by = {r["doc_id"]: r for r in out}
    assert len(out) == docs.count() + 4 and by[10**6]["score"] == by[10**6 + 1]["score"] < 0.3
    for s in by[10**6 + 2]["spans"]:
        assert "idiot" in ("you idiot! " * 3)[s["start"] : s["end"]]
    none = T.toxicity(spark.createDataFrame([(1, "a b", "")], DOC), labels.where("toxic = 0")).first()
    assert none["score"] < 1e-6
    assert T.toxicity(spark.createDataFrame([], DOC), labels).count() == 0


# --- language, quality -----------------------------------------------------------------------------


def test_language_on_held_out_rows_and_odd_rows(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text", "lang")
    odd = spark.createDataFrame([(10**6, None, None), (10**6 + 1, " 12 !!", None), (10**6 + 2, "Ж", None)], "doc_id long, text string, lang string")
    out = I.language_id(docs.unionByName(odd), docs.where("doc_id % 4 <> 2"), 200).collect()
    held = [r for r in out if r["doc_id"] % 4 == 2 and r["doc_id"] < 10**6]
    assert np.mean([r["lang_pred"] == r["lang"] for r in held]) > 0.97
    by = {r["doc_id"]: r for r in out}
    assert by[10**6]["lang_pred"] == by[10**6 + 1]["lang_pred"] == "und" != by[10**6 + 2]["lang_pred"]
    assert all(0 <= r["score"] <= 1 for r in out)
    assert I.language_id(odd, docs.where("false")).select("lang_pred").distinct().collect()[0][0] == "und"


def test_label_model_recovers_planted_accuracies():
    rng = np.random.default_rng(1)
    y = rng.random(20000) < 0.7
    accuracy = np.linspace(0.6, 0.95, len(Q.HEURISTICS))
    right = rng.random((len(y), len(accuracy))) < accuracy
    v = np.where(right, np.where(y, 1, -1)[:, None], np.where(y, -1, 1)[:, None])
    v[rng.random(v.shape) < 0.3] = 0
    pattern, count = np.unique(Q.patterns(v), return_counts=True)
    m = Q.LabelModel(pattern, count)
    assert abs(m.share - 0.7) < 0.03
    assert np.allclose(list(m.accuracy().values()), accuracy, atol=0.05)
    assert ((m.posterior(Q.patterns(v)) > 0.5) == y).mean() > 0.93


def test_quality_ranks_labels(spark):
    docs, labels = spark.read.parquet(f"{SF}/documents.parquet"), {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}
    out = [(r["score"], labels[r["doc_id"]]) for r in Q.weak_quality(docs).collect() if r["doc_id"] in labels]
    good, bad = [s for s, q in out if q], [s for s, q in out if not q]
    assert np.mean([g > b for g in good for b in bad]) > 0.9
    odd = Q.weak_quality(spark.createDataFrame([(1, None, "clash"), (2, "", "clash")], DOC)).collect()
    assert len(odd) == 2 and odd[0]["posterior"] == odd[1]["posterior"]


# --- pages, benchmark --------------------------------------------------------------------------------


def test_blocks_of_broken_html():
    text = lambda h: [b.text for b in X.blocks(h)]
    assert text("") == [] and text("plain  text\n") == ["plain text"]
    assert text("<p>a<p>b &amp; c &lt;d&gt; &eacute;&#x41;</p>x") == ["a", "b & c <d> éA", "x"]
    assert text("<div>1<script>if (a<b) '</p>'</script>2</div><!-- <p>no</p> -->3<style>p{}") == ["12", "3"]
    assert text("<title>t</title><p title='a > b'>x<br>y <b>z</p") == ["x y z"]
    assert text("a < b and <3") == ["a < b and <3"]


def test_field_on_held_out_pages(spark):
    model = X.train(600, 3)
    made = X.labelled_pages(80, 77)
    f, offs = X._batch([p for p, _ in made])
    assert (model.viterbi(f, offs) == np.concatenate([y for _, y in made])).mean() > 0.97
    rows = [(1, "u", None, "clash"), (2, "u", "", "clash"), (3, "v", "<nav><a href=/>Home</a></nav><article><h1>T &amp; t</h1><p>Some words in a line.</p></article><footer>&copy; x</footer>", "clash")]
    out = {r["page_id"]: r for r in X.extract_text(spark.createDataFrame(rows, "page_id long, url string, html string, text string"), model=model).collect()}
    assert out[1]["text"] == out[2]["text"] == "" and out[3]["text"] == "T & t\nSome words in a line." and out[3]["n_chars"] == 27


def test_outer_names_count_behind_utility_classes():
    inner = "".join(f'<div class="{" ".join(f"u{chr(97 + i)}{chr(97 + j)}" for j in range(9))}">' for i in range(4))
    page = X.blocks(f'<div id="comments">{inner}some words')
    assert len(page[0].names) == 37 and X._id("name comments") in np.ravel(X.block_features(page)).tolist()
    model = X.train(600, 3)
    made = [X.blocks(f'<body><article><h1>A title</h1><p>The first words of it.</p><p>More words of it.</p></article><div id="comments">{inner}<p>I have said it before.</p></div></div></div></div></div></body>')]
    f, offs = X._batch(made)
    assert model.viterbi(f, offs).tolist() == [1, 1, 1, 0]


def test_search_equals_scoring_every_item(spark):
    rng = random.Random(9)
    words = ["the", "of", "and"] * 10 + [f"w{i}" for i in range(80)]
    say = lambda n: " ".join(rng.choice(words) for _ in range(n))
    items = [(i, say(rng.randint(5, 30)) + ". " + say(rng.randint(2, 8)) + ".") for i in range(37)] + [(90, ""), (91, None), (3, "again the same item id. yes it is.")]
    index = D.Index([D.Item(i, t, 4) for i, t in items if t is not None])
    query = np.unique(np.concatenate([i.all for i in index.items[:3]]))
    known = [t for t in index.lookup(query).tolist() if t >= 0]
    for least in (0.2, 0.5, 0.9):
        got = {i: s for b in range(index.n_blocks) for i, s in index.wand(b, sorted(known), least)}
        want = {}
        for b, postings in enumerate(index.postings):
            for t in known:
                for i, w in postings.get(t, []):
                    want[i] = want.get(i, 0) + w
        assert {i for i, s in want.items() if s >= least + 1e-9} <= set(got) <= {i for i, s in want.items() if s >= least - 1e-9}
    docs = [(i, say(rng.randint(0, 400))) for i in range(60)] + [(100, None), (101, "")]
    planted = [(200 + i, say(50) + " " + t.upper().replace(" ", "\n") + " " + say(70), i, t) for i, t in items[:37]]
    rows = docs + [(d, t) for d, t, _, _ in planted]
    frame, bench = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    one = {(r["doc_id"], r["item_id"]) for r in D.contaminated(frame, bench).collect()}
    assert {(d, i) for d, _, i, _ in planted} <= one and not {d for d, _ in one} & set(range(60))
    assert one == {(r["doc_id"], r["item_id"]) for r in D.contaminated(frame, bench, shard_items=10).collect()}
    assert D.contaminated(frame, bench.where("false")).count() == 0
