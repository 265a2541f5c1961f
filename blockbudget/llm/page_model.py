"""Made-up pages with known main text, and the boosted trees learned from them.

Real pages carry no labels, so the model learns from pages drawn from a grammar of layouts:
menus, notices, headers, adverts, side columns, forms, comments and footers around (and inside)
an article, under many tag and attribute names, with and without wrappers.
"""

from __future__ import annotations

import random
from functools import lru_cache

import numpy as np

from .boosting import BoostedTrees

#: Pages drawn for training; a fixed bound.
PAGES = 1200


class _Maker:
    def __init__(self, rng: random.Random):
        self.rng = rng
        self.syllables = [rng.choice("bcdfghlmnprstvwz") + rng.choice("aeiouéäüó") + rng.choice(["", "n", "r", "s", "t"]) for _ in range(40)]
        self.lexicon = ["".join(rng.choices(self.syllables, k=rng.randint(1, 4))) for _ in range(300)]

    def word(self) -> str:
        return self.rng.choice(self.lexicon)

    def words(self, low: int, high: int) -> str:
        return " ".join(self.rng.choices(self.lexicon, k=self.rng.randint(low, high)))

    def sentences(self, low: int, high: int) -> str:
        mark = self.rng.choice(["", "", "", "&amp;&amp;", "***", "%%%"]) if self.rng.random() < 0.1 else ""
        out = []
        for _ in range(self.rng.randint(low, high)):
            s = self.words(1, 16).capitalize()
            if mark:
                s = s.replace(" ", mark + " ")
            out.append(s + self.rng.choice([".", ".", ".", ",", "!", "?"]))
        return " ".join(out)

    def attr(self, *tokens: str) -> str:
        r = self.rng
        if r.random() < 0.12:
            return ""
        token = r.choice(tokens)
        extra = r.choice(["", "", "", " clearfix", " row", " container", " box-" + str(r.randint(1, 9)), "-" + r.choice(["wrap", "inner", "area", "block", "list"])])
        return f' {r.choice(["class", "class", "id"])}="{token}{extra}"'

    def links(self, low: int, high: int) -> str:
        kind, r = self.rng.random(), self.rng
        # link texts are at times torn from prose: one word with its mark, or a whole sentence
        text = lambda: self.words(1, 4) if r.random() < 0.5 else r.choice(self.sentences(1, 2).split(" ")) if r.random() < 0.7 else self.sentences(1, 1)
        items = [f'<a href="/{self.word()}">{text()}</a>' for _ in range(r.randint(low, high))]
        if kind < 0.6:
            return "<ul>" + "".join(f"<li>{a}</li>" for a in items) + "</ul>"
        return r.choice([" | ", " ", "\n"]).join(items) if kind < 0.85 else "".join(f"<div>{a}</div>" for a in items)

    def inline(self, text: str) -> str:
        r = self.rng
        if r.random() < 0.25:
            w = text.split(" ")
            i = r.randrange(len(w))
            w[i] = r.choice(["<b>{}</b>", "<em>{}</em>", '<a href="/x">{}</a>', "<strong>{}</strong>", "<span>{}</span>", "<code>{}</code>"]).format(w[i])
            text = " ".join(w)
        return text.replace(". ", ".<br>", 1) if r.random() < 0.1 else text

    def boiler(self, kind: str) -> str:
        r = self.rng
        pick = r.choice
        if kind == "nav":
            return pick([f"<nav{self.attr('nav', 'menu', 'navbar', 'main-menu')}>{self.links(3, 9)}</nav>", f"<div{self.attr('nav', 'menu', 'navigation', 'topnav', 'breadcrumb', 'breadcrumbs')}>{self.links(2, 9)}</div>"])
        if kind == "header":
            body = pick([f"<h1>{self.words(1, 4)}</h1>", f"<div>{self.words(1, 5)}</div>", f"<p>{self.sentences(1, 2)}</p>", f"<a href='/'>{self.words(1, 3)}</a>"]) + (self.boiler("nav") if r.random() < 0.4 else "")
            return pick([f"<header{self.attr('header', 'site-header', 'top')}>{body}</header>", f"<div{self.attr('header', 'masthead', 'banner', 'site-header', 'topbar')}>{body}</div>"])
        if kind == "footer":
            body = pick(["&copy; ", "", "Copyright "]) + self.sentences(1, 3) + (self.links(2, 8) if r.random() < 0.5 else "")
            body = body if r.random() < 0.5 else f"<p>{body}</p>"
            return pick([f"<footer{self.attr('footer', 'site-footer', 'bottom')}>{body}</footer>", f"<div{self.attr('footer', 'site-footer', 'colophon', 'copyright', 'legal')}>{body}</div>"])
        if kind == "ad":
            body = pick([self.sentences(1, 3), f"<p>{self.sentences(1, 3)}</p>", f'<a href="/x">{self.words(3, 9)}</a>'])
            tag = pick(["div", "div", "aside", "section", "p"] if "<p>" not in body else ["div", "aside"])
            return f"<{tag}{self.attr('ad', 'ads', 'advert', 'advertisement', 'sponsored', 'promo', 'banner-ad', 'ad-slot')}>{body}</{tag}>"
        if kind == "notice":
            body = pick([self.sentences(1, 3), f"<p>{self.sentences(1, 3)}</p><button>{self.words(1, 2)}</button>"])
            return f"<div{self.attr('cookie', 'cookie-notice', 'consent', 'notice', 'gdpr', 'alert', 'newsletter', 'popup', 'modal', 'subscribe')}>{body}</div>"
        if kind == "side":
            body = pick([self.links(3, 10), f"<h3>{self.words(1, 4)}</h3>{self.links(2, 7)}", f"<h3>{self.words(1, 4)}</h3><p>{self.sentences(1, 4)}</p>", "".join(f"<p>{self.sentences(1, 3)}</p>" for _ in range(r.randint(1, 4)))])
            return pick([f"<aside{self.attr('sidebar', 'widget', 'related')}>{body}</aside>", f"<div{self.attr('sidebar', 'side', 'widget', 'related', 'recommended', 'trending', 'rail')}>{body}</div>"])
        if kind == "form":
            body = f"<label>{self.words(1, 4)}</label><input type='text'>" + pick(["", f"<p>{self.sentences(1, 2)}</p>", "<select><option>" + self.word() + "</option></select>"]) + f"<button>{self.words(1, 2)}</button>"
            return f"<form{self.attr('search', 'login', 'newsletter', 'contact')}>{body}</form>"
        if kind == "share":
            return f"<div{self.attr('share', 'social', 'sharing', 'tags')}>{self.links(2, 5)}</div>"
        many = r.randint(1, 7)
        each = lambda: pick([f"<p>{self.sentences(1, 5)}</p>", f"<div><b>{self.words(1, 2)}</b><p>{self.sentences(1, 5)}</p></div>", f"<span>{self.words(1, 3)}</span><p>{self.sentences(1, 6)}</p>"])
        head = pick(["", f"<h3>{self.words(1, 4)}</h3>"])
        form = pick([f"<ol{self.attr('commentlist', 'comments', 'replies')}>" + "".join(f"<li{self.attr('comment', 'reply')}>{each()}</li>" for _ in range(many)) + "</ol>", "".join(f"<div{self.attr('comment', 'reply', 'response')}>{each()}</div>" for _ in range(many)), "".join(f'<article class="comment">{each()}</article>' for _ in range(many))])
        return f"<{(t := pick(['section', 'div', 'div', 'aside']))} {pick(['class', 'id'])}=\"{pick(['comments', 'comment-section', 'reader-comments', 'discussion', 'disqus', 'responses'])}\">{head}{form}</{t}>"

    def article(self) -> str:
        """The main text; its pieces carry a mark that the labels are read from."""
        r, pick, m = self.rng, self.rng.choice, "\x01"
        parts = [f"<h1>{m}{self.words(1, 14)}</h1>"] if r.random() < 0.75 else []
        loose = r.random() < 0.15
        for _ in range(pick([1, 1, 2, 3, 4, 6, 9, 14])):
            kind = r.random()
            body = self.inline(self.sentences(1, pick([1, 2, 4, 9])))
            if loose and kind < 0.7:
                parts.append(f"<p><b>{m}{body}<br>" if r.random() < 0.4 else f"<p>{m}{body}")
            elif kind < 0.72:
                parts.append(f"<p>{m}{body}</p>")
            elif kind < 0.78:
                parts.append(f"<{(h := pick(['h2', 'h3', 'h4']))}>{m}{self.words(1, 8)}</{h}>")
            elif kind < 0.84:
                parts.append(f"<{(u := pick(['ul', 'ol']))}>" + "".join(f"<li>{m}{self.inline(self.words(2, 20))}</li>" for _ in range(r.randint(1, 7))) + f"</{u}>")
            elif kind < 0.88:
                parts.append(f"<blockquote>{m}{body}</blockquote>" if r.random() < 0.5 else f"<blockquote><p>{m}{body}</p></blockquote>")
            elif kind < 0.91:
                parts.append("<table>" + "".join("<tr>" + "".join(f"<td>{m}{self.words(1, 4)}</td>" for _ in range(3)) + "</tr>" for _ in range(r.randint(1, 5))) + "</table>")
            elif kind < 0.94:
                parts.append(f"<pre>{m}{self.words(3, 30)}</pre>")
            elif kind < 0.96:
                parts.append(f"<figure><img src='x.png'><figcaption>{m}{self.words(2, 12)}</figcaption></figure>")
            elif kind < 0.98:
                parts.append(f"<div>{m}{body}</div>")
            else:
                parts.append(self.boiler(pick(["ad", "share", "side", "form"])))
        if r.random() < 0.1:
            parts.insert(r.randint(0, len(parts)), self.boiler("ad"))
        body = "".join(parts)
        if r.random() < 0.25:
            body = f"<div{self.attr('content', 'entry-content', 'article-body', 'post-body', 'text')}>{body}</div>"
        if r.random() < 0.15:
            body += self.boiler(pick(["comments", "share"]))
        kind = r.random()
        if kind < 0.55:
            return f"<article{self.attr('post', 'article', 'story') if r.random() < 0.5 else ''}>{body}</article>"
        if kind < 0.7:
            return f"<main>{body}</main>"
        if kind < 0.95:
            return f"<{(t := pick(['div', 'section']))}{self.attr('content', 'article', 'post', 'entry', 'story', 'main', 'main-content', 'article-content')}>{body}</{t}>"
        return body

    def page(self) -> str:
        r, pick = self.rng, self.rng.choice
        before = [self.boiler(k) for k in ("notice", "header", "nav", "ad", "side", "form") if r.random() < 0.45]
        after = [self.boiler(k) for k in ("share", "comments", "side", "ad", "form", "notice") if r.random() < 0.35]
        r.shuffle(before), r.shuffle(after)
        if r.random() < 0.8:
            after.append(self.boiler("footer"))
        middle = self.article()
        if r.random() < 0.3:
            inner = "".join(before[-1:]) + middle + "".join(after[:1])
            middle = f"<{(t := pick(['div', 'main', 'div']))}{self.attr('wrapper', 'page', 'container', 'layout', 'site')}>{inner}</{t}>"
            before, after = before[:-1], after[1:]
        body = "".join(before) + middle + "".join(after)
        return f"<!DOCTYPE html><html><head><title>{self.words(2, 9)}</title><style>p{{margin:0}}</style></head><body>{body}" + ("</body></html>" if r.random() < 0.85 else "")


@lru_cache(maxsize=1)
def train(seed: int = 20) -> BoostedTrees:
    """The model of ``PAGES`` drawn pages; a container's label is whether main text lies below it."""
    from .extraction import Forest

    maker_rng = random.Random(seed)
    forest = Forest()
    for k in range(PAGES):
        maker = _Maker(random.Random(maker_rng.random()))
        forest.add(maker.page())
    arrays = forest.arrays()
    marked = np.array(["\x01" in t for t in forest.raw_texts()])
    label = marked.astype(np.int64)
    for own, above in forest.bottom_up(arrays):
        np.maximum.at(label, above, label[own])
    return BoostedTrees().fit(forest.features(arrays), label.astype(float))
