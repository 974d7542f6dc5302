"""Main text of web pages by a linear-chain conditional random field over leaf blocks (operator 9).

A forgiving tokeniser turns the page into leaf blocks: runs of text between block-level tags, with the
tags, classes and ids that stand above them.  The field has two states, boilerplate and article, and
hashed features of ancestors, names and text; it is trained on labelled pages that ``labelled_pages``
makes from a seed (many layouts, the label of every block is known) and decoded by Viterbi.

Scripts, styles, templates, comments, the head and what form controls hold never become blocks; a slash at the end of
their start tags closes nothing.  Formulas, drawings and what stands in objects, videos, canvases or frames for readers
who cannot see them are text like any other.  Character
references are decoded after tokenising, white space inside a block becomes one space, blocks are
trimmed and joined by one newline in page order.

Rules for odd input: null or empty html gives the empty text; html without tags is one block; tags left
open, closed twice or cut off at the end are tolerated; pages are handled whole; equal pages get equal
texts; rows that repeat a page_id are pages of their own; other columns pass through, but for text and n_chars, which
the result replaces.
"""

from __future__ import annotations

import html as H
import random
import re
import zlib

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame

from .crf import Model, Ragged

SIZE = 1 << 15
TAG = re.compile(
    r"""<(?:!--(?:.*?)(?:--!?>|\Z)|(/?)([a-zA-Z][^\s/>]*+)(?:([^>"']*+(?:"[^"]*+"[^>"']*+|'[^']*+'[^>"']*+)*+)>|([^>]*+)(?:>|\Z))|[!?/][^>]*+(?:>|\Z))""",
    re.S,
)
NAMES = re.compile(r"""(?:^|[\s"'/])(class|id|role)\s*+=\s*+(?:"([^"]*+)"|'([^']*+)'|([^\s"'>]++))""", re.I | re.S)
BLOCK = set("address article aside blockquote body button caption center dd details dialog dir div dl dt fieldset figcaption figure footer form frameset h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol optgroup option p pre search section select summary table tbody td tfoot th thead title tr ul textarea".split())
VOID = set("area base br col embed hr img input link meta param source track wbr".split())
RAW = set("script style template select textarea".split())  # code, and what a form control holds
TO_THE_END = {"script", "style", "textarea"}  # left open, they take the rest of the page
CLOSES_P = BLOCK - {"button", "option", "optgroup"}
GAP = re.compile(r"[\s]+")
PIECE = re.compile(r"[a-z]+")


class Block:
    __slots__ = ("text", "tag", "above", "names", "linked")

    def __init__(self, text: str, tag: str, above: tuple, names: tuple, linked: int):
        self.text, self.tag, self.above, self.names, self.linked = text, tag, above, names, linked


def blocks(page: str) -> list[Block]:
    """The leaf blocks of a page in page order, whitespace folded; none is empty."""
    out: list[Block] = []
    stack: list[tuple[str, tuple]] = []
    piece: list[str] = []
    linked, in_link, at, n = 0, False, 0, len(page)

    def close() -> None:
        nonlocal linked
        if piece:
            text = GAP.sub(" ", "".join(piece)).strip(" ")
            piece.clear()
            if text and not any(t in ("head", "title") for t, _ in stack):
                out.append(Block(text, stack[-1][0] if stack else "", tuple(t for t, _ in stack), tuple(x for _, names in stack for x in names), min(linked, len(text))))
        linked = 0

    def put(raw: str) -> None:
        nonlocal linked
        if raw:
            text = H.unescape(raw) if "&" in raw else raw
            piece.append(text)
            if in_link:
                linked += len(text)

    while at < n:
        m = TAG.search(page, at)
        if not m:
            put(page[at:])
            break
        put(page[at : m.start()])
        at = m.end()
        name = (m[2] or "").lower()
        if not name:
            continue
        if m[1]:
            if name == "a":
                in_link = False
            if name in BLOCK:
                close()
                in_link = False
                for k in range(len(stack) - 1, -1, -1):
                    if stack[k][0] == name:
                        del stack[k:]
                        break
            elif name == "br":
                piece.append(" ")
            continue
        if name in RAW:
            end = re.compile(rf"</{name}(?=[\s/>]|\Z)", re.I).search(page, at)
            if end:
                at = end.start()
            elif name in TO_THE_END:
                at = n
            if name in BLOCK:
                close()
            continue
        if name in ("br", "img", "input", "wbr", "hr"):
            piece.append("" if name == "wbr" else " ")
            if name == "hr":
                close()
            continue
        if name == "a":
            in_link = True
        if name not in BLOCK:
            continue
        close()
        if name in VOID:
            continue
        if name in CLOSES_P and stack and stack[-1][0] == "p":
            stack.pop()
        if name in ("li", "dd", "dt", "tr", "td", "th", "option") and stack and stack[-1][0] == name:
            stack.pop()
        if name == "body":
            stack[:] = [x for x in stack if x[0] not in ("head", "title")]
        attributes = m[3] if m[3] is not None else m[4] or ""
        names = tuple(x for a in NAMES.finditer(attributes) for x in PIECE.findall((a[2] or a[3] or a[4] or "").lower())) if "=" in attributes else ()
        stack.append((name, names))
    close()
    return out


CLASSES = {
    "nav": "nav navbar menu navigation topnav breadcrumb breadcrumbs pagination tabs links",
    "head": "header masthead site-header topbar branding logo banner-top",
    "foot": "footer site-footer bottom copyright legal colophon",
    "side": "sidebar aside widget rail related recommended trending popular more-stories teaser",
    "ad": "ad ads advert advertisement sponsor sponsored promo banner promoted outbrain",
    "notice": "cookie consent gdpr notice alert popup modal overlay newsletter-popup paywall banner-notice",
    "form": "search signup subscribe newsletter login contact-form",
    "talk": "comments comment comment-list replies discussion disqus responses comment-body",
    "share": "share social sharing follow toolbar meta-tools",
    "text": "content post entry article story article-body post-content entry-content main-content body-text text page-content",
}
SAYINGS = {
    "nav": "Home|About|Contact|News|Sport|Next|Previous|Archive|Help|Login|Products|Blog|Start|Inicio|Accueil|Startseite",
    "foot": "© 2024 All rights reserved.|Privacy policy|Terms of use|Imprint|Copyright|Contact us|Powered by",
    "notice": "We use cookies to improve your visit.|Accept all|Reject|This site uses cookies.|Please enable JavaScript.|Subscribe to continue reading.",
    "form": "Your e-mail|Subscribe|Search|Password|Send|Sign up|Name|Submit",
    "share": "Share|Tweet|Print|Follow us|Like",
    "side": "Related|Most read|Read more|You may also like|Trending",
    "ad": "Advertisement|Sponsored|Buy now|Save today|Shop now",
    "talk": "Comments|Reply|says:|Leave a comment|Report|Like|3 comments|Discussion|Responses",
}

UTILITIES = "flex grid block hidden relative absolute inset container row col col-md-6 col-lg-8 col-12 px-4 py-2 mt-2 mb-3 mx-auto gap-4 w-full h-full max-w-lg min-h-screen text-base text-sm font-bold leading-6 bg-white rounded shadow border items-center justify-between space-y-4 order-first overflow-hidden prose d-flex align-items-center content-center".split()

_ids: dict[str, int] = {}


def _id(feature: str) -> int:
    v = _ids.get(feature)
    if v is None:
        if len(_ids) > 200_000:
            _ids.clear()
        v = _ids[feature] = zlib.crc32(feature.encode("utf-8", "surrogatepass")) % SIZE
    return v


TELLING = {w.lower() for says in SAYINGS.values() for w in re.split(r"[ |]", says)}
SECTIONS = ("nav", "header", "footer", "aside", "form", "article", "main", "button", "menu", "dialog", "figure", "table")


def block_features(page: list[Block]) -> list[list[int]]:
    """The hashed features of every block, as many as it has."""
    out = []
    for i, b in enumerate(page):
        words = b.text.split(" ")
        size, above = len(b.text), set(b.above)
        link = b.linked / max(1, size)
        f = ["bias", f"tag {b.tag}", f"words {min(6, len(words).bit_length())}", f"chars {min(10, size.bit_length())}", f"link {int(link * 4)}", f"place {min(3, 4 * i // max(1, len(page)))}"]
        f += [f"in {t}" for t in SECTIONS if t in above]
        inner = next((t for t in reversed(b.above) if t in SECTIONS), "none")
        f += [f"inner {inner}", f"inner {inner} {b.tag}", f"end {b.text[-1] if not b.text[-1].isalnum() else 'w'}", f"tag {b.tag} link {int(link * 4)}"]
        if "©" in b.text:
            f.append("copyright sign")
        if i == 0:
            f.append("first")
        f += [f"name {x}" for x in dict.fromkeys(reversed(b.names))]
        if len(words) <= 12:
            f += [f"says {w}" for w in map(str.lower, words[:10]) if w in TELLING]
        out.append([_id(x) for x in f])
    return out


# --- labelled pages ---------------------------------------------------------------------------------

MARK = ""  # stands in every article block of a labelled page
SYLLABLES = "an ber co den el fir gu han is jo ken lu mi nor ou pre qua ri sto tu und vel wa xi yo zen ter ing ción ette".split()
OPEN = re.compile(r"<(div|section|aside|article|main|nav|header|footer|ul|li|p|blockquote|h[1-6])((?:\s[^>]*)?)>")


def with_utilities(rng: random.Random, body: str) -> str:
    """The same blocks in a page that is styled by many classes, with plain inner divs around what containers hold."""
    some = lambda: " ".join(rng.choice(UTILITIES) for _ in range(rng.randint(2, 12)))

    def styled(m: re.Match) -> str:
        tag, rest = m[1], m[2]
        if "class=" not in rest and rng.random() < 0.8:
            return f'<{tag}{rest} class="{some()}">'
        return re.sub(r'class="([^"]*)"', lambda c: f'class="{c[1]} {some()}"', rest and f"<{tag}{rest}>" or m[0])

    body = OPEN.sub(styled, body)
    wrap = rng.randint(0, 2)
    if wrap:  # paragraphs, wherever they stand, inside plain divs
        body = re.sub(r"(<p[\s>](?:(?!<p[\s>]|</?div|</?section|</?ul|</?article|</?li|</?main).)*?</p>)", lambda m: "".join(f'<div class="{some()}">' for _ in range(wrap)) + m[1] + "</div>" * wrap, body, flags=re.S)
    return body


def labelled_page(rng: random.Random, utility: float = 0.25) -> str:
    """One page; article blocks hold MARK; a share ``utility`` of pages carries many utility classes."""
    word = lambda: "".join(rng.choice(SYLLABLES) for _ in range(rng.randint(1, 4)))

    def sentence(most: int = 18) -> str:
        s = " ".join(word() for _ in range(rng.randint(1, most)))
        return s[:1].upper() + s[1:] + rng.choice([".", ".", ".", ".", "!", "?", ""])

    say = lambda kind: rng.choice(SAYINGS.get(kind, "").split("|")) if kind in SAYINGS and rng.random() < 0.5 else sentence(6)

    def holder(kind: str, tags: str, inner: str) -> str:
        tag = rng.choice(tags.split())
        plain = tag not in ("div", "section", "span", "ul")
        name = rng.choice(CLASSES[kind].split())
        attr = "" if plain and rng.random() < 0.6 else f' {rng.choice(["class", "id"])}="{name}{rng.choice(["", " x", "-1", " wide"])}"'
        return f"<{tag}{attr}>{inner}</{tag}>"

    links = lambda kind, n: "".join(f'<li><a href="/{word()}">{say(kind)}</a></li>' for _ in range(n))
    passage = lambda: " ".join(sentence() for _ in range(rng.choice([1, 1, 2, 3, 5, 9])))

    plain = rng.choice(["p"] * 8 + ["div", "section"])  # the element that this page writes paragraphs in

    def paragraph(mark: str) -> str:
        text = mark + passage()
        if rng.random() < 0.25:
            text = f"<b>{text}</b>" if rng.random() < 0.7 else f"<b>{text}<br>"
        if rng.random() < 0.15:
            text += f' <a href="/{word()}">{word()}</a> {word()}.'
        form = rng.random()
        if form < 0.8:
            return f"<{plain}>{text}" + (f"</{plain}>" if plain != "p" or rng.random() < 0.9 else "")
        if form < 0.87:
            return "<ul>" + "".join(f"<li>{mark}{sentence()}</li>" for _ in range(rng.randint(1, 5))) + "</ul>"
        if form < 0.92:
            return f"<blockquote>{text}</blockquote>"
        if form < 0.96:
            return f"<h{rng.randint(2, 4)}>{mark}{sentence(7)}</h{rng.randint(2, 4)}>"
        return f"<table><tr><td>{mark}{word()}</td><td>{mark}{word()}</td></tr></table>"

    def heading(kind: str) -> str:
        level = rng.randint(2, 5)
        return rng.choice([f"<h{level}>{say(kind)}</h{level}>", f"<h{level}>{say(kind)}</h{level}>", f"<p>{say(kind)}</p>", ""])

    boil = {
        "nav": lambda: holder("nav", "nav nav div ul", f"<ul>{links('nav', rng.randint(2, 9))}</ul>"),
        "head": lambda: holder("head", "header header div", rng.choice([f"<h1>{sentence(4)}</h1>", f"<p>{sentence(5)}</p>", f"<div>{sentence(4)}</div>", f"<a href='/'>{word()}</a>"])),
        "foot": lambda: holder("foot", "footer footer div", rng.choice([f"&copy; {word()}.{word()} &middot; {passage()}", f"<p>{say('foot')}</p><ul>{links('foot', 3)}</ul>", f"<p>{passage()}</p>"])),
        "side": lambda: holder("side", "aside aside div section", heading("side") + rng.choice([f"<ul>{links('side', rng.randint(2, 6))}</ul>", f"<p>{passage()}</p>"])),
        "ad": lambda: holder("ad", "div div div aside section", rng.choice([sentence(12), passage(), f"<p>{passage()}</p>", f"<a href='/x'>{say('ad')}</a>"])),
        "notice": lambda: holder("notice", "div div section dialog", f"<p>{say('notice')} {rng.choice(['', passage()])}</p><button>{say('notice')}</button>"),
        "form": lambda: f"<form action='/go'>" + holder("form", "div p label fieldset", say("form")) + f"<label>{say('form')}</label><input name=q><button>{say('form')}</button></form>",
        "talk": lambda: holder("talk", "section div div ul", heading("talk") + "".join(rng.choice(["<div class='comment'><p>{}</p></div>", "<li class='comment'><p>{}</p></li>", "<article class='comment'><p>{}</p></article>", "<p>{}</p>"]).format(passage()) for _ in range(rng.randint(1, 5)))),
        "share": lambda: holder("share", "div ul", f"<ul>{links('share', 3)}</ul>"),
    }
    body = [paragraph(MARK) for _ in range(rng.choice([1, 1, 2, 4, 8, 15, 30]))]
    for kind in ("ad", "side", "share", "form", "notice"):
        if rng.random() < 0.15:
            body.insert(rng.randint(0, len(body)), boil[kind]())
    if rng.random() < 0.12:
        body.append(boil["talk"]())
    title = f"<h1>{MARK}{rng.choice([sentence(9), passage()])}</h1>" if rng.random() < 0.85 else ""
    if title and rng.random() < 0.15:
        title = f"<header>{title}</header>"
    inner = title + "".join(body)
    form = rng.random()
    if form < 0.55:
        text = f"<article{rng.choice(['', '', ' class=post', ' id=story'])}>{inner}</article>"
    elif form < 0.68:
        text = f"<main>{inner}</main>"
    elif form < 0.74:
        text = inner
    else:
        text = holder("text", "div section div", inner)
    if rng.random() < 0.3:
        text = f"<div class='{rng.choice(['wrap', 'container', 'row', 'page', 'col'])}'>{text}</div>"
    before = [boil[k]() for k, p in (("notice", 0.2), ("head", 0.45), ("nav", 0.8), ("form", 0.2), ("ad", 0.5), ("side", 0.2)) if rng.random() < p]
    if rng.random() < 0.3:
        rng.shuffle(before)
    after = [boil[k]() for k, p in (("share", 0.2), ("ad", 0.2), ("talk", 0.35), ("side", 0.35), ("form", 0.2), ("nav", 0.1), ("notice", 0.1), ("foot", 0.85)) if rng.random() < p]
    if rng.random() < 0.06:  # a fragment: nothing but a few short blocks of an article
        before, after, text = [], [], f"<article>{''.join(f'<p>{MARK}{sentence(9)}</p>' for _ in range(rng.randint(1, 3)))}</article>"
    body = f"{''.join(before)}{text}{''.join(after)}"
    if rng.random() < utility:
        body = with_utilities(rng, body)
    return f"<!DOCTYPE html><html><head><title>{sentence()}</title><style>p{{}}</style></head><body>{body}</body></html>"


def labelled_pages(n: int, seed: int, utility: float = 0.25) -> list[tuple[list[Block], np.ndarray]]:
    rng, out = random.Random(seed), []
    for _ in range(n):
        page = blocks(labelled_page(rng, utility))
        y = np.array([MARK in b.text for b in page], np.int64)
        for b in page:
            b.text = b.text.replace(MARK, "")
        out.append(([b for b in page if b.text], y[[bool(b.text) for b in page]] if page else y))
    return out


def _batch(pages: list[list[Block]]) -> tuple[list[Ragged], np.ndarray]:
    offs = np.concatenate([[0], np.cumsum([len(p) for p in pages])]).astype(np.int64)
    rows = [f for p in pages for f in block_features(p)]
    edges = np.concatenate([[0], np.cumsum([len(f) for f in rows])]).astype(np.int64)
    return [Ragged(np.fromiter((x for f in rows for x in f), np.int64, edges[-1]), edges)], offs


def train(pages: int = 5000, seed: int = 11) -> Model:
    made = labelled_pages(pages, seed)
    model = Model(SIZE, 2)
    batches = []
    for a in range(0, len(made), 100):
        f, offs = _batch([p for p, _ in made[a : a + 100]])
        batches.append((f, offs, np.concatenate([y for _, y in made[a : a + 100]])))
    return model.fit(batches, epochs=16)


def main_texts(model: Model, pages: list[str]) -> list[str]:
    parsed = [blocks(p) for p in pages]
    f, offs = _batch(parsed)
    state = model.viterbi(f, offs) if offs[-1] else np.zeros(0, np.int64)
    return ["\n".join(b.text for b, s in zip(p, state[offs[i] : offs[i + 1]], strict=True) if s) for i, p in enumerate(parsed)]


def extract_text(pages: DataFrame, html: str = "html", model: Model | None = None, group_chars: int = 4 << 20) -> DataFrame:
    """The columns of ``pages`` but html, with text and n_chars."""
    model = model or train()
    pages = pages.select(*[c for c in pages.columns if c not in ("text", "n_chars")])
    keep = [c for c in pages.columns if c != html]
    rows = pages.select(*keep, html)

    def run(batches):
        for b in batches:
            lo, size, html_at = 0, 0, b.num_columns - 1
            column = b.column(html_at).fill_null("")
            lens = pa.compute.binary_length(column).to_numpy(zero_copy_only=False) if len(column) else np.zeros(0, np.int64)
            for hi in range(1, len(column) + 1):
                size += int(lens[hi - 1])
                if size >= group_chars or hi == len(column):
                    texts = main_texts(model, column.slice(lo, hi - lo).to_pylist())
                    part = b.slice(lo, hi - lo)
                    yield pa.RecordBatch.from_arrays([*part.columns[:html_at], pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], [*keep, "text", "n_chars"])
                    lo, size = hi, 0

    kinds = "".join(f"`{f.name}` {f.dataType.simpleString()}, " for f in rows.schema if f.name != html)
    return rows.mapInArrow(run, f"{kinds}text string, n_chars long")
