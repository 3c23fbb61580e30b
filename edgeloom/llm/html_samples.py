"""Labelled web pages for fitting the extractor: written from random layouts, with marks around main text."""

from __future__ import annotations

import numpy as np

from .html_extract import DROPPED_MARK, KEPT_MARK

_SYLLABLES = "ka to re mi lan ver ost in dra sel po nu tha er el qui dor an es un ba lo".split()


class _Writer:
    def __init__(self, rng: np.random.Generator):
        self.rng = rng

    def chance(self, p: float) -> bool:
        return self.rng.random() < p

    def pick(self, *options: str) -> str:
        return options[self.rng.integers(len(options))]

    def words(self, lo: int, hi: int) -> str:
        return " ".join("".join(self.rng.choice(_SYLLABLES, self.rng.integers(1, 4))) for _ in range(self.rng.integers(lo, hi)))

    def prose(self, lo: int = 1, hi: int = 6) -> str:
        return " ".join(self.words(2, 16).capitalize() + self.pick(".", ".", ".", "!", "?", ", " + self.words(2, 6) + ".") for _ in range(self.rng.integers(lo, hi)))

    def rich(self, text: str) -> str:
        if self.chance(0.2):
            text += f' <a href="#">{self.words(1, 3)}</a> ' + self.prose(1, 2)
        return f"<{t}>{self.words(1, 4)}</{t}> {text}" if self.chance(0.15) and (t := self.pick("b", "em", "strong", "i")) else text

    def naming(self, *names: str) -> str:
        if self.chance(0.12):
            return ""
        name = self.pick(*names)
        name = self.pick(name, name, f"site-{name}", f"{name}-wrap", f"col {name}", f"{name}Box", f"js-{name} {name}--{self.rng.integers(9)}")
        return f' {self.pick("class", "class", "id")}="{name}"'

    def links(self, tag: str = "ul") -> str:
        items = [f'<li><a href="/{i}">{self.words(1, 4)}</a>' + self.pick("</li>", "</li>", "") for i in range(self.rng.integers(2, 9))]
        return f"<{tag}>{''.join(items)}</{tag}>" if self.chance(0.8) else " | ".join(f'<a href="/{i}">{self.words(1, 3)}</a>' for i in range(self.rng.integers(2, 7)))

    # boilerplate -----------------------------------------------------------------------------------
    def nav(self) -> str:
        tag = self.pick("nav", "nav", "div", "div")
        return f"<{tag}{self.naming('nav', 'menu', 'navbar', 'breadcrumbs', 'navigation')}>{self.links()}</{tag}>"

    def header(self) -> str:
        tag = self.pick("header", "div")
        return f"<{tag}{self.naming('header', 'masthead', 'branding', 'topbar')}><{(h := self.pick('h1', 'div', 'p', 'span'))}>{self.words(1, 5)}</{h}>{'<p>' + self.prose(1, 2) + '</p>' if self.chance(0.5) else ''}{self.nav() if self.chance(0.4) else ''}</{tag}>"

    def footer(self) -> str:
        tag = self.pick("footer", "footer", "div")
        return f"<{tag}{self.naming('footer', 'copyright', 'colophon', 'legal')}>{self.pick('&copy; ', 'Copyright ', '')}{self.prose(1, 4)}{self.links() if self.chance(0.4) else ''}{'<p>' + self.prose(1, 3) + '</p>' if self.chance(0.4) else ''}</{tag}>"

    def side(self) -> str:
        tag = self.pick("aside", "aside", "div")
        inner = "".join(self.pick(f"<h3>{self.words(1, 4)}</h3>", f"<p>{self.prose(1, 4)}</p>", self.links()) for _ in range(self.rng.integers(1, 5)))
        return f"<{tag}{self.naming('sidebar', 'widget', 'rail', 'side')}>{inner}</{tag}>"

    def ad(self) -> str:
        inner = self.pick(self.prose(1, 4), f"<p>{self.prose(1, 3)}</p>", f'<a href="/buy">{self.words(2, 9)}</a>')
        return f'<{(t := self.pick("div", "div", "section", "aside"))} {self.pick("class", "id")}="{self.pick("ad", "ads", "advert", "banner", "promo", "sponsored", "ad-slot", "advertisement")}">{inner}</{t}>'

    def notice(self) -> str:
        return f'<div {self.pick("class", "id")}="{self.pick("cookie-notice", "notice", "alert", "consent", "popup", "cookie-banner", "gdpr", "modal")}"><p>{self.prose(1, 4)}</p><button>{self.words(1, 2)}</button></div>'

    def form(self) -> str:
        return f"<form{self.naming('search', 'login', 'newsletter', 'subscribe', 'signup')}><label>{self.words(1, 4)}</label><input type=text><p>{self.prose(1, 2)}</p><select><option>{self.words(1, 2)}<option>{self.words(1, 2)}</select><button>{self.words(1, 2)}</button></form>"

    def related(self) -> str:
        return f"<{(t := self.pick('div', 'section'))}{self.naming('related', 'share', 'social', 'recommended', 'popular', 'tags')}><h3>{self.words(1, 4)}</h3>{self.links()}</{t}>"

    def comments(self) -> str:
        one = lambda: f"<{(t := self.pick('div', 'li', 'article'))}{self.naming('comment', 'reply')}><b>{self.words(1, 3)}</b><p>{self.prose(1, 5)}</p></{t}>"
        return f'<{(t := self.pick("section", "div", "ol"))} {self.pick("class", "id")}="{self.pick("comments", "comment-list", "discussion", "replies", "user-comments")}"><h3>{self.words(1, 3)}</h3>{"".join(one() for _ in range(self.rng.integers(1, 7)))}</{t}>'

    # main text -------------------------------------------------------------------------------------
    def block(self) -> str:
        kind = self.rng.random()
        if kind < 0.62:
            text = self.rich(self.prose(1, 8))
            return self.pick(f"<p>{text}</p>", f"<p>{text}</p>", f"<p>{text}", f"<p><b>{self.words(2, 9)}<br><p>{text}</p>", f"<div>{text}</div>")
        if kind < 0.74:
            return f"<{(h := self.pick('h2', 'h3', 'h2'))}>{self.words(1, 8)}</{h}>"
        if kind < 0.84:
            return f"<{(t := self.pick('ul', 'ol'))}>{''.join('<li>' + self.rich(self.prose(1, 3)) + self.pick('</li>', '') for _ in range(self.rng.integers(2, 6)))}</{t}>"
        if kind < 0.9:
            return f"<blockquote><p>{self.prose(1, 4)}</p></blockquote>"
        if kind < 0.94:
            return f"<pre>{self.words(4, 30)}</pre>"
        if kind < 0.97:
            return f"<figure><img src=x><figcaption>{self.words(3, 12)}</figcaption></figure>"
        return "<table>" + "".join(f"<tr><td>{self.words(1, 4)}<td>{self.words(1, 6)}</tr>" for _ in range(self.rng.integers(2, 5))) + "</table>"

    def article(self) -> str:
        heading = f"<h1>{self.words(2, 12)}</h1>"
        if self.chance(0.2):
            heading = f"<header>{heading}</header>"
        parts = [KEPT_MARK + (heading if self.chance(0.85) else "")]
        extras = [self.ad, self.related, self.form, self.notice, self.nav]
        for _ in range(self.rng.choice([0, 1, 2, 4, 8, 14])):
            parts.append(self.block())
            if self.chance(0.05):
                parts.append(DROPPED_MARK + extras[self.rng.integers(len(extras))]() + KEPT_MARK)
        if len(parts) == 1 and not parts[0].removeprefix(KEPT_MARK):
            parts.append(f"<p>{self.prose(1, 5)}</p>")
        parts.append(DROPPED_MARK)
        if self.chance(0.2):
            parts.append(self.comments())
        if self.chance(0.15):
            parts.append(self.related())
        tag = self.pick("article", "article", "main", "div", "div", "section")
        name = self.naming("content", "article", "post", "entry", "main", "story", "post-body", "article-text") if tag in ("div", "section") or self.chance(0.3) else ""
        out = f"<{tag}{name}>{''.join(parts)}</{tag}>"
        for _ in range(self.rng.integers(0, 3)):
            wrap = self.pick("div", "main", "section")
            out = f"<{wrap}{self.pick('', ' class=wrapper', ' class=\"container\"', ' id=page', ' class=\"row\"')}>{out}</{wrap}>"
        return out


def write_page(rng: np.random.Generator) -> str:
    w = _Writer(rng)
    before = [f() for f, p in ((w.header, 0.5), (w.nav, 0.75), (w.notice, 0.3), (w.ad, 0.5), (w.form, 0.2), (w.side, 0.2)) if w.chance(p)]
    after = [f() for f, p in ((w.side, 0.35), (w.comments, 0.3), (w.related, 0.3), (w.ad, 0.3), (w.form, 0.2), (w.notice, 0.15), (w.footer, 0.85)) if w.chance(p)]
    rng.shuffle(before)
    head = f"<head><title>{w.words(2, 9)}</title><script>var x='</p>';</script><style>p{{margin:0}}</style></head>"
    return f"<!DOCTYPE html><html>{head}<body>{''.join(before)}{w.article()}{''.join(after)}" + w.pick("</body></html>", "")
