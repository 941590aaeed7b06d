"""Main text of web pages by a linear-chain conditional random field over DOM leaf blocks, decoded by Viterbi.

Features are the tags and names (class, id, role) of the elements above a block and the look of its text; the chain links
neighbouring blocks.  The weights are fitted by gradient ascent on the exact likelihood of labelled pages, which are written by a seeded
generator of page layouts (no page of the corpus is needed), so every run has the same model.

Defined results: null, empty and textless pages give the empty text; cut-off markup is read to its end; repeated rows give equal
texts; white space inside a block becomes one space, and blocks are joined by two line feeds.
"""

from __future__ import annotations

import random
import re
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import table
from .html_blocks import Block, parse

#: Parts of class, id and role names, by what they tell; fixed lists.
NAME_HINTS = {
    "ad": r"^ads?$|^ad[-_]|[-_]ads?$|[-_]ad[-_]|advert|sponsor|promo|banner|adslot|adbox|dfp|outbrain|taboola",
    "comment": r"comment|reply|replies|disqus|discussion|respond|guestbook",
    "side": r"sidebar|side[-_]|aside|widget|rail|related|recommend|popular|trending|teaser|complementary",
    "menu": r"menu|^nav|[-_]nav|navbar|navigation|breadcrumb|crumb|tabs|toolbar|pagination|pager|toc",
    "head": r"header|masthead|topbar|site[-_]?title|logo|brand",
    "foot": r"footer|foot[-_]|^foot$|copyright|legal|contentinfo|colophon",
    "notice": r"cookie|consent|notice|gdpr|popup|modal|overlay|alert|newsletter|subscri|signup|paywall|dialog",
    "share": r"share|social|follow|tags?$|byline|meta$",
    "form": r"form|login|search|signin|register|input|button|btn",
    "content": r"content|article|post[-_]?(body|text|content)?$|entry|story|main|body[-_]?(text|copy)?|prose|text$",
}
_HINTS = {k: re.compile(v) for k, v in NAME_HINTS.items()}
TAGS = "a address article aside b blockquote body button caption code dd details dialog div dl dt em fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header i label li main nav ol p pre section select small span strong summary table tbody td th thead tr ul".split()
LENGTHS = [15, 30, 60, 120, 250, 500, 1500]


def names_of() -> list[str]:
    out = ["bias", "hidden"] + [f"above:{t}" for t in TAGS] + [f"leaf:{t}" for t in TAGS] + [f"name:{h}" for h in NAME_HINTS] + [f"near:{h}" for h in NAME_HINTS]
    out += [f"length:{i}" for i in range(len(LENGTHS) + 1)] + [f"link:{i}" for i in range(4)]
    return out + ["stop", "commas", "upper", "copyright", "rights", "first", "second", "last", "only", "leafless", "in-article-p", "in-main-p", "nested-article", "words:1", "words:2-4"]


NAMES = names_of()
NUMBER = {k: i for i, k in enumerate(NAMES)}


@lru_cache(50_000)
def hints(name: str) -> tuple[str, ...]:
    return tuple(k for k, r in _HINTS.items() if r.search(name))


@lru_cache(50_000)
def of_path(tags: tuple[str, ...], names: tuple[str, ...]) -> frozenset[int]:
    on = {f"above:{t}" for t in tags} | {f"name:{h}" for n in names for h in hints(n)}
    if tags:
        on.add(f"leaf:{tags[-1]}")
    if names:
        on |= {f"near:{h}" for h in hints(names[-1])}
    if "p" in tags:
        on |= {f"in-{t}-p" for t in ("article", "main") if t in tags}
    if tags.count("article") > 1:
        on.add("nested-article")
    if not set(tags) - {"html", "body"}:
        on.add("leafless")
    return frozenset(NUMBER[k] for k in on if k in NUMBER)


def active(block: Block, n: int) -> list[int]:
    t = block.text
    on = ["bias", f"length:{sum(len(t) > x for x in LENGTHS)}", f"link:{0 if block.link < 0.05 else 1 if block.link < 0.35 else 2 if block.link < 0.8 else 3}"]
    if block.hidden:
        on.append("hidden")
    if t[-1] in ".!?…:;\"'”»":
        on.append("stop")
    if t.count(",") > 1:
        on.append("commas")
    if t.isupper():
        on.append("upper")
    if "©" in t:
        on.append("copyright")
    if "ights reserved" in t:
        on.append("rights")
    gaps = t.count(" ")
    if gaps == 0:
        on.append("words:1")
    elif gaps < 4:
        on.append("words:2-4")
    if block.index == 0:
        on.append("first")
    elif block.index == 1:
        on.append("second")
    if block.index == n - 1:
        on.append("last")
    if n == 1:
        on.append("only")
    return [NUMBER[k] for k in on] + list(of_path(block.tags, block.names))


class Chain:
    """Two labels (0 frame, 1 content): a weight for each feature towards content, and weights of starts and steps."""

    def __init__(self):
        self.w, self.start, self.step = np.zeros(len(NAMES)), np.zeros(2), np.zeros((2, 2))

    def scores(self, blocks: list[Block]) -> list[float]:
        w = self.w
        return [float(w[active(b, len(blocks))].sum()) for b in blocks]

    def decode(self, blocks: list[Block]) -> list[int]:
        if not blocks:
            return []
        (s00, s01), (s10, s11) = self.step.tolist()
        e = self.scores(blocks)
        a, b = self.start.tolist()
        b += e[0]
        back = []
        for x in e[1:]:
            to_a, to_b = a + s00 >= b + s10, a + s01 > b + s11
            back.append((0 if to_a else 1, 0 if to_b else 1))
            a, b = max(a + s00, b + s10), max(a + s01, b + s11) + x
        path = [int(b > a)]
        for came in reversed(back):
            path.append(came[path[-1]])
        return path[::-1]

    def fit(self, pages: list[tuple[list[Block], list[int]]], epochs: int = 150, rate: float = 0.08, decay: float = 2e-4) -> Chain:
        n, longest = len(pages), max(len(b) for b, _ in pages)
        x = np.zeros((n, longest, len(NAMES)), np.float32)
        y, live = np.zeros((n, longest), np.int64), np.zeros((n, longest), bool)
        for i, (blocks, labels) in enumerate(pages):
            for t, b in enumerate(blocks):
                x[i, t, active(b, len(blocks))] = 1
            y[i, : len(labels)], live[i, : len(labels)] = labels, True
        flat = x.reshape(-1, len(NAMES))
        params = [self.w, self.start, self.step]
        m, v = [0 * p for p in params], [0 * p for p in params]
        total = live.sum()
        for turn in range(1, epochs + 1):
            e = (flat @ self.w.astype(np.float32)).reshape(n, longest)
            emit = np.stack((np.zeros_like(e), e), axis=2).astype(np.float64)
            f, g = np.zeros((longest, n, 2)), np.zeros((longest, n, 2))
            f[0] = self.start + emit[:, 0]
            for t in range(1, longest):
                nxt = np.logaddexp(f[t - 1][:, :1] + self.step[0], f[t - 1][:, 1:] + self.step[1]) + emit[:, t]
                f[t] = np.where(live[:, t, None], nxt, f[t - 1])
            for t in range(longest - 2, -1, -1):
                ahead = g[t + 1] + emit[:, t + 1]
                prev = np.logaddexp(ahead[:, :1] + self.step[:, 0], ahead[:, 1:] + self.step[:, 1])
                g[t] = np.where(live[:, t + 1, None], prev, 0)
            z = np.logaddexp(f[-1][:, 0], f[-1][:, 1])
            post = np.exp(f + g - z[None, :, None]).transpose(1, 0, 2)
            d_e = np.where(live, y - post[:, :, 1], 0)
            d_start = np.stack([(y[:, 0] == k) - post[:, 0, k] for k in (0, 1)], axis=1).sum(0)
            d_step = np.zeros((2, 2))
            for t in range(1, longest):
                on = live[:, t]
                for a in (0, 1):
                    for b in (0, 1):
                        pair = np.exp(f[t - 1][:, a] + self.step[a, b] + emit[:, t, b] + g[t][:, b] - z)
                        d_step[a, b] += (((y[:, t - 1] == a) & (y[:, t] == b)) - pair)[on].sum()
            for p, d, mm, vv in zip(params, (flat.T @ d_e.reshape(-1).astype(np.float32), d_start, d_step), m, v):
                d = d / total - decay * p
                mm += 0.1 * (d - mm)
                vv += 0.01 * (d * d - vv)
                p += rate * (mm / (1 - 0.9**turn)) / (np.sqrt(vv / (1 - 0.99**turn)) + 1e-8)
        return self


class Writer:
    """Labelled pages: each text is written with a mark that tells its label, in layouts with and without telling tags."""

    def __init__(self, seed: int):
        self.r = random.Random(seed)
        self.words = ["".join(self.r.choice("bcdfglmnprstv") + self.r.choice("aeiou") for _ in range(self.r.randint(1, 4))) for _ in range(600)]

    def phrase(self, a: int, b: int) -> str:
        return " ".join(self.r.choice(self.words) for _ in range(self.r.randint(a, b))).capitalize()

    def prose(self, a: int = 1, b: int = 6) -> str:
        return " ".join(self.phrase(4, 18).replace(" ", ", ", self.r.randint(0, 2)) + "." for _ in range(self.r.randint(a, b)))

    def say(self, label: int, text: str) -> str:
        return f"\x01{label}\x02{text}"

    def link(self, label: int, a: int = 1, b: int = 3) -> str:
        return f'<a href="/{self.r.choice(self.words)}">{self.say(label, self.phrase(a, b))}</a>'

    def pick(self, *options):
        return self.r.choice(options)

    def menu(self) -> str:
        n = self.r.randint(3, 9)
        if self.r.random() < 0.7:
            inner = "<ul>" + "".join(f"<li>{self.link(0)}</li>" for _ in range(n)) + "</ul>"
        else:
            inner = "".join(f"<div>{self.link(0)}</div>" for _ in range(n))
        return self.pick(f"<nav>{inner}</nav>", f'<div class="menu">{inner}</div>', f'<div id="navbar">{inner}</div>', f"<div>{inner}</div>", f'<nav class="breadcrumbs">{inner}</nav>', f'<div role="navigation">{inner}</div>')

    def header(self) -> str:
        inner = self.pick(f"<h1>{self.say(0, self.phrase(1, 3))}</h1>", f"<p>{self.say(0, self.phrase(2, 6))}</p>", f'<a class="logo" href="/">{self.say(0, self.phrase(1, 2))}</a>', f"<div>{self.say(0, self.phrase(1, 3))}</div><p>{self.say(0, self.prose(1, 1))}</p>")
        return self.pick(f"<header>{inner}</header>", f'<div class="header">{inner}</div>', f'<div id="masthead">{inner}</div>', f"<header>{inner}{self.menu()}</header>", f'<header class="site-header" role="banner">{inner}</header>')

    def notice(self) -> str:
        inner = self.pick(f"<p>{self.say(0, self.prose(1, 3))}</p><button>{self.say(0, self.phrase(1, 2))}</button>", f"{self.say(0, self.prose(1, 2))}", f"<h3>{self.say(0, self.phrase(2, 4))}</h3><p>{self.say(0, self.prose(1, 2))}</p>{self.link(0)}")
        name = self.pick("cookie-notice", "cookie-banner", "consent", "newsletter", "popup", "notice", "gdpr", "subscribe-box", "alert", "modal")
        return self.pick(f'<div class="{name}">{inner}</div>', f'<div id="{name}">{inner}</div>', f'<section class="{name}">{inner}</section>', f'<aside class="{name}">{inner}</aside>')

    def ad(self) -> str:
        inner = self.pick(self.say(0, self.prose(1, 2)), f"<p>{self.say(0, self.prose(1, 2))}</p>", self.link(0, 3, 9))
        name = self.pick("ad", "ads", "advert", "advertisement", "sponsored", "ad-slot", "promo", "banner-ad")
        return self.pick(f'<div class="{name}">{inner}</div>', f'<div id="{name}">{inner}</div>', f'<aside class="{name}">{inner}</aside>', f'<section class="{name}">{inner}</section>')

    def side(self) -> str:
        inner = "".join(self.pick(f"<h3>{self.say(0, self.phrase(1, 4))}</h3>", f"<p>{self.say(0, self.prose(1, 2))}</p>", f"<ul>{''.join(f'<li>{self.link(0, 2, 8)}</li>' for _ in range(self.r.randint(2, 6)))}</ul>") for _ in range(self.r.randint(1, 4)))
        name = self.pick("sidebar", "side-rail", "widget", "related", "recommended", "popular-posts")
        return self.pick(f"<aside>{inner}</aside>", f'<aside class="{name}">{inner}</aside>', f'<div class="{name}">{inner}</div>', f'<div id="{name}">{inner}</div>', f'<section class="{name}">{inner}</section>')

    def comments(self) -> str:
        one = lambda: self.pick(f"<p>{self.say(0, self.prose(1, 3))}</p>", f"<b>{self.say(0, self.phrase(1, 2))}</b><p>{self.say(0, self.prose(1, 4))}</p>", self.say(0, self.prose(1, 3)))
        wrap = self.pick(lambda x: f'<div class="comment">{x}</div>', lambda x: f"<li>{x}</li>", lambda x: f'<article class="comment">{x}</article>', lambda x: f"<div>{x}</div>")
        head = self.pick("", f"<h2>{self.say(0, self.phrase(1, 2))}</h2>", f"<h3>{self.say(0, self.phrase(1, 3))}</h3>")
        inner = head + "".join(wrap(one()) for _ in range(self.r.randint(1, 6)))
        name = self.pick("comments", "comment-list", "reader-comments", "replies", "disqus_thread", "discussion")
        return self.pick(f'<section class="{name}">{inner}</section>', f'<div id="{name}">{inner}</div>', f'<div class="{name}">{inner}</div>', f'<ol class="{name}">{inner}</ol>', f'<section id="{name}">{inner}</section>')

    def form(self) -> str:
        inner = f"<label>{self.say(0, self.phrase(1, 3))}</label><input name=q>" + self.pick(f"<button>{self.say(0, self.phrase(1, 2))}</button>", f"<p>{self.say(0, self.prose(1, 2))}</p>", f"<select><option>{self.say(0, self.phrase(1, 2))}<option>{self.say(0, self.phrase(1, 2))}</select>")
        return self.pick(f"<form>{inner}</form>", f'<form class="search">{inner}</form>', f'<div class="login"><form>{inner}</form></div>')

    def footer(self) -> str:
        inner = self.pick(self.say(0, "© " + self.phrase(1, 3) + " · " + self.prose(1, 1)), f"<p>{self.say(0, '© 2020 ' + self.phrase(1, 3) + '. All rights reserved.')}</p>", f"<p>{self.say(0, self.prose(1, 2))}</p>", f"<ul>{''.join(f'<li>{self.link(0)}</li>' for _ in range(4))}</ul><p>{self.say(0, self.prose(1, 1))}</p>")
        return self.pick(f"<footer>{inner}</footer>", f'<div class="footer">{inner}</div>', f'<div id="footer">{inner}</div>', f'<footer role="contentinfo">{inner}</footer>')

    def share(self) -> str:
        return f'<div class="{self.pick("share", "social-links", "share-buttons")}">' + "".join(self.link(0, 1, 1) for _ in range(3)) + "</div>"

    def paragraph(self) -> str:
        k = self.r.random()
        if k < 0.58:
            return f"<p>{self.say(1, self.prose())}</p>"
        if k < 0.62:
            return f"<p>{self.say(1, self.phrase(20, 400))}</p>"
        if k < 0.68:
            return f"<p>{self.say(1, self.phrase(1, 4))}.</p>"
        if k < 0.76:
            return f"<{(h := self.pick('h2', 'h3', 'h4'))}>{self.say(1, self.phrase(1, 7))}</{h}>"
        if k < 0.82:
            return "<ul>" + "".join(f"<li>{self.say(1, self.phrase(2, 14))}</li>" for _ in range(self.r.randint(2, 5))) + "</ul>"
        if k < 0.86:
            return f"<blockquote>{self.pick('<p>', '')}{self.say(1, self.prose(1, 3))}</blockquote>"
        if k < 0.89:
            return f"<figure><img src=x><figcaption>{self.say(1, self.phrase(3, 12))}.</figcaption></figure>"
        if k < 0.92:
            return "<table>" + "".join(f"<tr><td>{self.say(1, self.phrase(1, 3))}</td><td>{self.say(1, self.phrase(1, 5))}</td></tr>" for _ in range(3)) + "</table>"
        if k < 0.95:
            return f"<pre><code>{self.say(1, self.phrase(3, 20))}</code></pre>"
        return f"<p><b>{self.say(1, self.phrase(2, 6))}</b> {self.prose()} <a href=/x>{self.phrase(1, 3)}</a> {self.prose(1, 2)}"

    def page(self) -> str:
        r = self.r.random
        body = []
        title = self.pick(f"<h1>{self.say(1, self.phrase(2, 10))}</h1>", f"<h1>{self.say(1, self.phrase(2, 10))}</h1>", f"<h2>{self.say(1, self.phrase(2, 10))}</h2>", f"<header><h1>{self.say(1, self.phrase(2, 10))}</h1></header>", "")
        for _ in range(self.pick(1, 1, *range(2, 13))):
            body.append(self.paragraph())
            if r() < 0.05:
                body.append(self.pick(self.ad, self.side, self.notice, self.share, self.menu, self.form)())
        inside = title + "".join(body)
        if r() < 0.12:
            inside += self.share()
        if r() < 0.12:
            inside += self.comments()
        if r() < 0.06:
            inside += self.footer()
        name = self.pick("content", "article-body", "post", "entry-content", "story", "main-content", "text")
        main = self.pick(
            f"<article>{inside}</article>", f"<article>{inside}</article>", f"<main><article>{inside}</article></main>", f"<main>{inside}</main>", f'<div class="{name}">{inside}</div>', f'<div id="{name}">{inside}</div>', f"<div><div>{inside}</div></div>",
            f'<section class="{name}">{inside}</section>', f'<article class="{name}">{inside}</article>', f"<div>{inside}</div>", f'<div role="main">{inside}</div>', f"<table><tr><td>{self.menu()}</td><td>{inside}</td></tr></table>",
        )
        if r() < 0.08:  # a text and nothing else
            if r() < 0.6:
                one = self.say(1, self.pick(self.prose(1, 2), self.phrase(1, 6), self.phrase(5, 60)))
                return self.pick(f"<p>{one}", f"<article><p>{one}</p></article>", f"<body><article>{one}", f"<main><p>{one}</main>", f'<div class="content">{one}</div>')
            return f"<html><body>{self.pick(inside, main, ''.join(body))}</body></html>"
        top = [f() for f, p in ((self.notice, 0.25), (self.header, 0.5), (self.menu, 0.75), (self.ad, 0.4), (self.form, 0.2), (self.side, 0.15)) if r() < p]
        low = [f() for f, p in ((self.comments, 0.35), (self.side, 0.4), (self.ad, 0.25), (self.form, 0.15), (self.notice, 0.15), (self.footer, 0.85)) if r() < p]
        if r() < 0.4:
            self.r.shuffle(top)
            head, tail = low[:-1], low[-1:]
            self.r.shuffle(head)
            low = head + tail
        whole = "".join(top) + main + "".join(low)
        if r() < 0.3:
            whole = f'<div id="{self.pick("page", "wrapper", "container", "root")}">{whole}</div>'
        return f"<!DOCTYPE html><html><head><title>x</title><style>p{{}}</style></head><body>{whole}</body></html>"

    def labelled(self) -> tuple[list[Block], list[int]]:
        blocks, labels = [], []
        for b in parse(self.page()):
            marks = [int(x) for x in re.findall("\x01([01])\x02", b.text)]
            b.text = re.sub("\x01[01]\x02", "", b.text)
            if marks and b.text:
                b.index = len(blocks)
                blocks.append(b)
                labels.append(marks[0])
        return blocks, labels


@lru_cache(1)
def model(pages: int = 700, seed: int = 9) -> Chain:
    writer = Writer(seed)
    return Chain().fit([x for _ in range(pages) if (x := writer.labelled())[0]])


def main_text(page: str | None, chain: Chain) -> str:
    blocks = parse(page)
    return "\n\n".join(b.text for b, y in zip(blocks, chain.decode(blocks)) if y)


def extract(pages: DataFrame) -> DataFrame:
    """pages(page_id, url, html) -> (page_id, url, text, n_chars); map only."""
    given = pages.sparkSession.sparkContext.broadcast(model())

    def run(batches):
        for b in batches:
            texts = [main_text(h, given.value) for h in b.column("html").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("page_id"), b.column("url"), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])

    kinds = ", ".join(f"{c} {pages.schema[c].dataType.simpleString()}" for c in ("page_id", "url"))
    return pages.select("page_id", "url", "html").mapInArrow(run, f"{kinds}, text string, n_chars long")


def op9_html_extraction(spark, sf_dir: str) -> DataFrame:
    """Every page's main text; null and empty pages give an empty text, repeated rows each give a row."""
    return extract(table(spark, sf_dir, "pages"))
