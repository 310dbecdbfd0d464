"""Invented pages with known main text: what the block labeller learns from.

Layouts vary at random: semantic or nameless containers, menus, headers, notices, adverts,
side columns, forms, reader comments and footers around (and inside) an article whose own
blocks are headings, paragraphs, lists, quotations and tables. Words are random syllables,
now and then with words typical of such parts.
"""

from __future__ import annotations

import random

# Names that authors give to parts of pages, and words that stand there
NAMES = {
    "menu": "nav menu navbar navigation topnav breadcrumb breadcrumbs tabs links toc".split(),
    "header": "header masthead top banner branding logo site-header topbar page-header".split(),
    "notice": "notice cookie consent cookie-banner gdpr alert popup modal warning announcement overlay".split(),
    "ad": "ad ads advert advertisement sponsor sponsored promo ad-slot banner-ad promotion".split(),
    "side": "sidebar aside widget related recommended popular trending side more-stories share social tags author-box newsletter".split(),
    "form": "form search login signup subscribe contact search-form newsletter-form register".split(),
    "comments": "comments comment comment-list discussion responses replies thread comment-body reader-comments disqus".split(),
    "footer": "footer bottom copyright site-footer legal colophon page-footer credits".split(),
    "main": "content main article post entry story body post-body article-body entry-content main-content text page".split(),
}
TAGS = {"menu": "nav nav div ul", "header": "header header div", "notice": "div div aside section dialog", "ad": "div div aside ins", "side": "aside aside div section", "form": "form form div", "comments": "section div div ol ul", "footer": "footer footer div", "main": "article article main div div section td"}
TYPICAL = {
    "menu": "home about contact news blog shop help login archive".split(),
    "header": "welcome search login menu subscribe".split(),
    "notice": "we use cookies accept decline privacy settings continue agree".split(),
    "ad": "sponsored buy now offer sale discount click free".split(),
    "side": "related popular share tweet follow subscribe read more next previous tags".split(),
    "form": "name email password search submit send message".split(),
    "comments": "reply says wrote commented like report ago great thanks".split(),
    "footer": "copyright all rights reserved privacy terms contact imprint 2024".split(),
}
SYLLABLES = "an be ca den el fi gor hu in ja ko lim mo ne or pa qui ro sta ten un ver wa xi yo zu th ing tion er é ñ ü ß ment ado ción".split()


def _words(r: random.Random, n: int, kind: str | None = None) -> str:
    own = TYPICAL.get(kind, [])
    out = [r.choice(own) if own and r.random() < 0.3 else "".join(r.choices(SYLLABLES, k=r.randint(1, 4))) for _ in range(max(1, n))]
    if kind is None or r.random() < 0.4:
        for i in range(0, n, r.randint(4, 12)):
            out[i] = out[i].capitalize()
            if i:
                out[i - 1] += r.choice([".", ".", ",", "?"])
        out[-1] += r.choice([".", ".", ".", "", "!", "&amp;"])
    if r.random() < 0.05:
        out = [w + r.choice(["%%%", "***", "###", "&amp;&amp;", "$$$"]) for w in out]
    return " ".join(out)


class _Page:
    def __init__(self, r: random.Random):
        self.r, self.html, self.labels = r, [], []
        self.named, self.semantic = r.random() < 0.85, r.random() < 0.8

    def open(self, kind: str, default: str = "div") -> str:
        r = self.r
        tag = r.choice(TAGS[kind].split()) if self.semantic else ("div" if r.random() < 0.8 else default)
        name = r.choice(NAMES[kind]) if self.named or tag not in ("nav", "header", "footer", "article", "main", "aside", "form") else None
        if tag in ("nav", "header", "footer", "article", "main", "aside", "form") and r.random() < 0.5:
            name = None
        how = r.choice(["class", "class", "id"])
        self.html.append(f"<{tag}" + (f' {how}="{name}{r.choice(["", "", "-" + str(r.randint(1, 9)), " x" + r.choice(SYLLABLES)])}"' if name else "") + ">")
        return tag

    def leaf(self, tag: str, text: str, label: int, link: bool = False) -> None:
        inner = f'<a href="/{self.r.randint(0, 99)}">{text}</a>' if link else text
        self.html.append(f"<{tag}>{inner}</{tag}>" if tag else inner)
        self.labels.append(label)

    def part(self, kind: str) -> None:
        r = self.r
        tag = self.open(kind)
        if kind in ("menu", "footer", "side", "header") and r.random() < 0.75:
            if r.random() < 0.4:
                self.leaf(r.choice(["h2", "h3", "h4", "div"]), _words(r, r.randint(1, 3), kind), 0)
            if tag not in ("ul", "ol"):
                self.html.append("<ul>")
            for _ in range(r.randint(2, 8)):
                self.leaf("li", _words(r, r.randint(1, 5 if kind == "menu" else 9), kind), 0, link=r.random() < 0.85)
            if tag not in ("ul", "ol"):
                self.html.append("</ul>")
        if kind == "comments":
            self.leaf(r.choice(["h2", "h3", "li"]), _words(r, 2, kind), 0)
            for _ in range(r.randint(1, 6)):
                inner = r.choice(["div", "li", "article"])
                self.html.append(f'<{inner} class="{r.choice(["comment", "comment-item", "reply", "c" + str(r.randint(1, 9))])}">')
                if r.random() < 0.6:
                    self.leaf(r.choice(["span", "div", "cite", "h4"][1:2] + ["div", "h4"]), _words(r, 2, kind), 0)
                for _ in range(r.randint(1, 2)):
                    self.leaf("p", _words(r, r.randint(3, 60)), 0)
                self.html.append(f"</{inner}>")
        elif kind == "form":
            for _ in range(r.randint(1, 4)):
                self.leaf(r.choice(["p", "div", "legend", "button"]), _words(r, r.randint(1, 6), kind), 0)
        elif kind in ("ad", "notice") or r.random() < 0.5:
            for _ in range(r.randint(1, 2)):
                sign = r.choice(["&copy; ", "&middot; ", "&raquo; "]) if kind == "footer" and r.random() < 0.5 else ""
                self.leaf(r.choice(["", "", "p", "div"]), sign + _words(r, r.randint(2, 25), kind if r.random() < 0.5 else None), 0, link=r.random() < 0.2)
                if self.html[-1][:1] != "<":
                    break
        self.html.append(f"</{tag}>")

    def article(self) -> None:
        r = self.r
        wrap = self.open("main")
        inner = self.open("main") if r.random() < 0.35 else None
        if r.random() < 0.9:
            self.leaf(r.choice(["h1", "h1", "h1", "h2"]), _words(r, r.randint(2, 14)), 1)
        for _ in range(r.randint(1, 22)):
            x = r.random()
            if x < 0.70:
                self.leaf("p", _words(r, r.choice([1, 3, 8, 20, 40, 80, 160])), 1)
            elif x < 0.76:
                self.html.append("<p><b>")
                self.leaf("", _words(r, r.randint(2, 30)), 1)
                self.html.append("<br>")
            elif x < 0.82:
                self.leaf(r.choice(["h2", "h3"]), _words(r, r.randint(1, 8)), 1)
            elif x < 0.87:
                kind = r.choice(["ul", "ol"])
                self.html.append(f"<{kind}>")
                for _ in range(r.randint(2, 6)):
                    self.leaf("li", _words(r, r.randint(2, 20)), 1)
                self.html.append(f"</{kind}>")
            elif x < 0.90:
                self.leaf(r.choice(["blockquote", "pre", "figcaption"]), _words(r, r.randint(3, 40)), 1)
            elif x < 0.92:
                self.html.append("<table><tr>")
                for _ in range(r.randint(2, 5)):
                    self.leaf("td", _words(r, r.randint(1, 4)), 1)
                self.html.append("</tr></table>")
            elif x < 0.95:
                self.leaf(r.choice(["div", "section"]), _words(r, r.randint(10, 80)), 1)
            else:
                self.part(r.choice(["ad", "ad", "notice", "side", "form"]))
        if r.random() < 0.15:
            self.part("comments")
        if inner:
            self.html.append(f"</{inner}>")
        self.html.append(f"</{wrap}>")


def page(seed: int) -> tuple[str, list[int]]:
    """A page and the label of each of its leaf blocks, 1 for main text."""
    r = random.Random(seed)
    p = _Page(r)
    title = _words(r, 6)
    p.html.append(f"<!DOCTYPE html><html><head><title>{title}</title><style>p{{margin:0}}</style></head><body>")
    p.labels.append(0)
    if r.random() < 0.25:  # an outer wrapper
        p.html.append('<div class="%s">' % r.choice(["wrapper", "container", "page", "site"]))
    for kind, chance in (("notice", 0.3), ("header", 0.5), ("menu", 0.8), ("ad", 0.5), ("side", 0.25), ("form", 0.2)):
        if r.random() < chance:
            p.part(kind)
    p.article()
    for kind, chance in (("ad", 0.25), ("comments", 0.4), ("side", 0.45), ("form", 0.25), ("notice", 0.1), ("menu", 0.1), ("footer", 0.85)):
        if r.random() < chance:
            p.part(kind)
    p.html.append("</body></html>")
    return "".join(p.html), p.labels
