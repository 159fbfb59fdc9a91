"""Labelled pages for training the extractor: seeded, invented, with many ways to mark up the same parts.

The label is an attribute, data-y, of the element that holds a part; features never see it.
"""

from __future__ import annotations

import random

_SYLLABLES = "an ter on ra le du mi so ka tin vel por esh und ber alo qui sta nor ine".split()


def _words(r: random.Random, n: int) -> str:
    return " ".join("".join(r.choice(_SYLLABLES) for _ in range(r.randint(1, 3))) for _ in range(max(1, n)))


def _prose(r: random.Random, low: int = 1, high: int = 60) -> str:
    """Sentences; some words linked, strong or followed by a reference, as in articles. Length tells little: any part can be short."""
    out, high = [], max(low, min(high, r.choice([2, 4, 12, 60])))
    for _ in range(r.choice([1, 1, 2, 4])):
        s = _words(r, r.randint(low, high)).capitalize() + r.choice([".", ".", ".", "?", "!", ""])
        roll = r.random()
        if roll < 0.1:
            s = f'<a href="/{_words(r, 1)}">{s}</a>' if len(s) < 60 else s
        elif roll < 0.2:
            s = f"<{r.choice(['b', 'em', 'i', 'strong', 'span'])}>{s}"
        elif roll < 0.3:
            s += " &amp; " + _words(r, 3)
        out.append(s)
    return " ".join(out)


def _links(r: random.Random) -> str:
    n = r.randint(2, 8)
    if r.random() < 0.7:
        return "<ul>" + "".join(f'<li><a href="/{_words(r, 1)}">{_words(r, r.randint(1, 3))}</a></li>' for _ in range(n)) + "</ul>"
    return " | ".join(f'<a href="/{_words(r, 1)}">{_words(r, r.randint(1, 3))}</a>' for _ in range(n))


def _marked(r: random.Random, tags: list[str], names: list[str], inside: str, label: int) -> str:
    tag, name = r.choice(tags), r.choice(names)
    mark = "" if not name else f' {r.choice(["class", "class", "id"])}="{name}"'
    return f'<{tag}{mark} data-y="{label}">{inside}</{tag}>'


def _noise(r: random.Random) -> str:
    """A part that is not the article: with links, with prose, or with fields."""
    kind = r.randrange(11)
    prose = "".join(f"<p>{_prose(r)}</p>" for _ in range(r.randint(1, 3))) if r.random() < 0.6 else _prose(r)
    if kind == 0:
        return _marked(r, ["nav"], ["", "menu", "main-nav", "navbar"], _links(r), 0)
    if kind == 1:
        return _marked(r, ["div", "ul", "section"], ["menu", "nav", "navigation", "breadcrumbs", "breadcrumb", "topbar", "pagination", "tags"], _links(r), 0)
    if kind == 2:
        return _marked(r, ["div", "aside", "section", "p"], ["ad", "ads", "advert", "advertisement", "sponsored", "promo", "banner", "ad-box"], prose, 0)
    if kind == 3:
        return _marked(r, ["aside"], ["", "sidebar", "related", "widget"], r.choice([prose, _links(r), f"<h3>{_words(r, 2)}</h3>" + _links(r)]), 0)
    if kind == 4:
        return _marked(r, ["div", "section"], ["sidebar", "side", "related", "related-posts", "recommended", "widget", "share", "social"], r.choice([prose, _links(r)]), 0)
    if kind == 5:
        return _marked(r, ["div", "section", "p"], ["notice", "cookie-notice", "cookies", "cookie-banner", "consent", "alert", "gdpr", "popup", "modal"], prose + r.choice(["", "<button>Ok</button>"]), 0)
    if kind == 6:
        return _marked(r, ["form"], ["", "search", "newsletter", "login", "subscribe"], f'<label>{_words(r, 2)}</label><input name="q"><p>{_prose(r)}</p><button>{_words(r, 1)}</button>', 0)
    if kind == 7:
        each = "".join(f'<{t}{c}>{r.choice(["<b>" + _words(r, 1) + "</b>", ""])}<p>{_prose(r)}</p></{t}>' for t, c in [r.choice([("li", ""), ("div", ' class="comment"'), ("article", ' class="comment"'), ("div", "")])] * r.randint(1, 4))
        return _marked(r, ["section", "div", "ol"], ["comments", "comment-list", "reader-comments", "responses", "replies", "discussion"], r.choice([f"<h2>{_words(r, 2)}</h2>", ""]) + each, 0)
    if kind == 8:
        return _marked(r, ["footer"], ["", "footer", "site-footer"], r.choice(["&copy; ", ""]) + r.choice([prose, _links(r), _words(r, 5)]), 0)
    if kind == 9:
        return _marked(r, ["header"], ["", "header", "site-header", "masthead"], r.choice(["", f"<h1>{_words(r, 2)}</h1>", f"<p>{_words(r, 6)}</p>"]) + _links(r), 0)
    return _marked(r, ["div"], ["header", "masthead", "footer", "copyright", "subscribe", "newsletter", "legal"], r.choice([prose, _links(r)]), 0)


def _article(r: random.Random) -> str:
    title = f"<h1>{_words(r, r.randint(2, 12))}{r.choice(['', '.'])}</h1>" if r.random() < 0.85 else ""
    if title and r.random() < 0.1:
        title = f"<header>{title}</header>"
    parts = [title]
    for _ in range(r.randint(1, 12)):
        roll = r.random()
        if roll < 0.7:
            parts.append(f"<p>{_prose(r)}{r.choice(['</p>', '</p>', '</p>', '<br>'])}")
        elif roll < 0.78:
            parts.append(f"<h2>{_words(r, r.randint(1, 6))}</h2>")
        elif roll < 0.84:
            parts.append("<ul>" + "".join(f"<li>{_prose(r, 1, 12)}</li>" for _ in range(r.randint(2, 5))) + "</ul>")
        elif roll < 0.88:
            parts.append(f"<blockquote>{r.choice(['', '<p>'])}{_prose(r)}</blockquote>")
        elif roll < 0.91:
            parts.append("<table>" + "".join(f"<tr><td>{_words(r, 2)}</td><td>{r.randint(1, 99)}</td></tr>" for _ in range(r.randint(1, 4))) + "</table>")
        elif roll < 0.93:
            parts.append(f"<pre>{_words(r, 8)}</pre>")
        elif roll < 0.94:
            parts.append(f"<div>{_prose(r)}</div>")
        elif roll < 0.96:
            parts.append(_prose(r))
        else:
            parts.append(_noise(r))
    inside = "".join(parts) if r.random() < 0.95 else _prose(r)
    kind = r.randrange(8)
    if kind < 3:
        return _marked(r, ["article"], ["", "", "post", "story"], inside, 1)
    if kind == 3:
        return '<main data-y="1">' + r.choice([inside, f"<article>{inside}</article>"]) + "</main>"
    if kind == 4:
        return _marked(r, ["div", "section"], ["content", "article", "post", "entry", "entry-content", "article-body", "main", "main-content", "story", "post-body"], inside, 1)
    if kind == 5:
        return f'<div class="content" data-y="1"><div class="{r.choice(["post", "text", "body", "inner"])}">{inside}</div></div>'
    if kind == 6:
        return f'<div data-y="1">{inside}</div>'
    return f'<section data-y="1">{inside}</section>'


def labelled_page(seed: int) -> str:
    r = random.Random(seed)
    before = "".join(_noise(r) for _ in range(r.randint(0, 4)))
    after = "".join(_noise(r) for _ in range(r.randint(0, 4)))
    body = before + _article(r) + after
    for _ in range(r.randint(0, 2)):
        body = f'<div{r.choice(["", " class=wrapper", " id=page", " class=container", " class=layout"])}>{body}</div>'
    page = f"<!DOCTYPE html><html><head><title>{_words(r, 3)}</title><style>p{{}}</style></head><body>{body}</body></html>"
    return page if r.random() < 0.9 else page[: int(len(page) * r.uniform(0.5, 1))]
