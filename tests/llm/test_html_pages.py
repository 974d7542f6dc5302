"""Hand-written layouts, none of which the page generator makes, with the text that a reader would call the article."""

import pytest

from latentspark.llm import html_text as X

P = ["The council met on Monday evening and heard from nine speakers.", "Most of them asked for a later date, two for an earlier one.", "A vote will follow in May, the chair said after the meeting."]
TEXT = "\n".join(P)
PARAGRAPHS = "".join(f"<p>{p}</p>" for p in P)
TITLE = "Council hears nine speakers"


def links(*words):
    return "".join(f"<li><a href='/{w}'>{w}</a></li>" for w in words)


LAYOUTS = {
    "semantic": (f"<body><header><h1>The Daily</h1></header><nav><ul>{links('Home', 'News', 'Sport')}</ul></nav><main><article><h1>{TITLE}</h1>{PARAGRAPHS}</article></main><footer><p>© 2024 The Daily</p></footer></body>", f"{TITLE}\n{TEXT}"),
    "script with a slash": (f"<body><script src='a.js'/>var leak = 1;</script><style/>p{{color:red}}</style><article><h1>{TITLE}</h1>{PARAGRAPHS}</article></body>", f"{TITLE}\n{TEXT}"),
    "formula": (f"<article><h1>{TITLE}</h1>{PARAGRAPHS}<p>Let <math><mi>x</mi></math> be the count.</p></article>", f"{TITLE}\n{TEXT}\nLet x be the count."),
    "fallback": (f"<article><h1>{TITLE}</h1>{PARAGRAPHS}<p>See <object data='a.pdf'>the full report</object> and <video src=v>the film</video> for more.</p></article>", f"{TITLE}\n{TEXT}\nSee the full report and the film for more."),
    "open select": (f"<article><h1>{TITLE}</h1><select><option>one{PARAGRAPHS}</article>", None),
    "divs with a sidebar": (f"<div id='header'><a href='/'>The Daily</a></div><div id='menu'><ul>{links('Home', 'World', 'Local')}</ul></div><div id='content'><h1>{TITLE}</h1>{PARAGRAPHS}</div><div id='sidebar'><h3>Most read</h3><ul>{links('Rain', 'Trains', 'Prices')}</ul></div><div id='footer'>Copyright The Daily</div>", f"{TITLE}\n{TEXT}"),
    "comments": (f"<article class='post'><h1>{TITLE}</h1>{PARAGRAPHS}</article><section id='comments'><h3>Comments</h3><div class='comment'><p>I was there and it was loud.</p></div><div class='comment'><p>So was I.</p></div></section>", f"{TITLE}\n{TEXT}"),
    "cookie notice": (f"<div class='cookie-banner'><p>We use cookies to improve your visit.</p><button>Accept all</button></div><main><h1>{TITLE}</h1>{PARAGRAPHS}</main>", f"{TITLE}\n{TEXT}"),
    "advert inside": (f"<article><h1>{TITLE}</h1><p>{P[0]}</p><div class='advert'><p>Buy now and save today.</p></div><p>{P[1]}</p><p>{P[2]}</p></article>", f"{TITLE}\n{TEXT}"),
    "newsletter form": (f"<article><h1>{TITLE}</h1>{PARAGRAPHS}<form action='/s'><label>Your e-mail</label><input name=e><button>Subscribe</button></form></article>", f"{TITLE}\n{TEXT}"),
    "references": ("<article><p>Salt &amp; vinegar &#8211; caf&eacute;,&nbsp;open\n  daily</p></article>", "Salt & vinegar – café, open daily"),
    "list and quote": (f"<nav><a href='/'>Home</a></nav><article><h2>{TITLE}</h2>{PARAGRAPHS}<ul><li>first demand</li><li>second demand</li></ul><blockquote>We will wait, said one.</blockquote></article>", f"{TITLE}\n{TEXT}\nfirst demand\nsecond demand\nWe will wait, said one."),
}


@pytest.fixture(scope="module")
def model():
    return X.train()


@pytest.mark.parametrize("name", LAYOUTS)
def test_layout(model, name):
    page, want = LAYOUTS[name]
    got = X.main_texts(model, [page])[0]
    if want is None:
        assert all(p in got for p in P)
    else:
        assert got == want


def test_empty_table_and_clashing_names(spark):
    kinds = "page_id long, url string, html string, text long, n_chars string"
    small = X.train(200, 3)
    assert X.extract_text(spark.createDataFrame([], kinds), model=small).columns == ["page_id", "url", "text", "n_chars"]
    rows = [(1, "u", "<article><p>Same words in both.</p></article>", 5, "x")] * 2 + [(None, None, None, None, None)]
    out = X.extract_text(spark.createDataFrame(rows, kinds), model=small).collect()
    assert sorted((r["text"], r["n_chars"]) for r in out)[0] == ("", 0) and len({r["text"] for r in out if r["page_id"]}) == 1 and len(out) == 3
