"""Labelled pages for training the extractor: random sites of many layouts, written with known main text.

Text that belongs to the article is written between the private-use characters MARK and END, which the trainer takes out
again; so labels follow from the same parser that extraction uses.
"""

from __future__ import annotations

import random

MARK, END = "\ue000", "\ue001"

#: Usual class and id words for parts of a page.
NAMES = {
    "nav": "nav menu navbar navigation breadcrumb breadcrumbs pagination tabs toc".split(),
    "header": "header masthead topbar site-header branding logo top".split(),
    "footer": "footer site-footer copyright legal bottom colophon".split(),
    "aside": "sidebar aside widget related rail trending popular recommended more tags".split(),
    "ad": "ad ads advert advertisement sponsor sponsored promo banner promoted".split(),
    "notice": "notice cookie consent alert gdpr popup modal disclaimer newsletter subscribe paywall".split(),
    "comments": "comments comment reply replies discussion respond responses disqus thread".split(),
    "share": "share social follow buttons toolbar".split(),
    "main": "content main article post entry story body article-body post-content entry-content text page".split(),
}
_SYLLABLES = "an be co de en fu ga hi in jo ka le mo na or pe qui re sta ti un ver wo xi yo zu".split()


class PageWriter:
    def __init__(self, seed: int):
        self.r = random.Random(seed)

    def words(self, n: int) -> str:
        r = self.r
        out = ["".join(r.choices(_SYLLABLES, k=r.randint(1, 4))) for _ in range(n)]
        if r.random() < 0.15:
            out = [w + r.choice(("###", "$$$", "&amp;", " |", "%")) for w in out]
        text = " ".join(out)
        return text if r.random() < 0.2 else text.capitalize() + r.choice((".", ".", "!", "?"))

    def length(self) -> int:
        return max(1, int(self.r.lognormvariate(2.6, 1.3)))

    def attr(self, kind: str, chance: float = 0.7) -> str:
        r = self.r
        if r.random() > chance:
            return ""
        name = r.choice(NAMES[kind])
        if r.random() < 0.3:
            name = r.choice(("box", "block", "wrap", "row", "c1")) + r.choice((" ", "-", "_")) + name
        return f' {r.choice(("class", "class", "id"))}="{name}"'

    def para(self, label: bool, tag: str = "p") -> str:
        text = self.words(self.length())
        if self.r.random() < 0.15:
            text = text.replace(" ", f' <a href="/x">{self.words(1)}</a> ', 1)
        if self.r.random() < 0.1:
            text = f"<b>{text}</b>"
        return f"<{tag}>{MARK}{text}{END}</{tag}>" if label else f"<{tag}>{text}</{tag}>"

    def links(self, n: int) -> str:
        return "<ul>" + "".join(f'<li><a href="/{i}">{self.words(self.r.randint(1, 3))}</a></li>' for i in range(n)) + "</ul>"

    def article_blocks(self) -> list[str]:
        r, out = self.r, []
        for _ in range(r.randint(1, 12)):
            kind = r.random()
            if kind < 0.72:
                out.append(self.para(True))
            elif kind < 0.82:
                out.append(self.para(True, r.choice(("h2", "h3", "h4"))))
            elif kind < 0.9:
                out.append(f"<{(t := r.choice(('ul', 'ol')))}>" + "".join(self.para(True, "li") for _ in range(r.randint(1, 5))) + f"</{t}>")
            elif kind < 0.94:
                out.append("<blockquote>" + self.para(True) + "</blockquote>")
            elif kind < 0.97:
                out.append("<table>" + "".join("<tr>" + self.para(True, "td") * r.randint(1, 3) + "</tr>" for _ in range(r.randint(1, 3))) + "</table>")
            else:
                out.append("<pre>" + MARK + self.words(self.length()) + END + "</pre>")
        return out

    def junk(self, kind: str) -> str:
        r = self.r
        semantic = r.random() < 0.6
        if kind == "nav":
            tag = "nav" if semantic else "div"
            return f"<{tag}{self.attr('nav', 0.4 if semantic else 1)}>{self.links(r.randint(2, 8))}</{tag}>"
        if kind == "header":
            tag = "header" if semantic else "div"
            return f"<{tag}{self.attr('header', 0.4 if semantic else 1)}>" + self.para(False, r.choice(("h1", "div", "p", "span"))) + (self.links(3) if r.random() < 0.5 else "") + f"</{tag}>"
        if kind == "footer":
            tag = "footer" if semantic else "div"
            inner = f"&copy; {self.words(r.randint(1, 30))} &middot; {self.words(3)}" if r.random() < 0.6 else self.para(False) + self.links(3)
            return f"<{tag}{self.attr('footer', 0.4 if semantic else 1)}>{inner}</{tag}>"
        if kind == "aside":
            tag = "aside" if semantic else r.choice(("div", "section"))
            inner = "".join(r.choice((self.para(False), self.links(3), self.para(False, "h3"))) for _ in range(r.randint(1, 3)))
            return f"<{tag}{self.attr('aside', 0.4 if semantic else 1)}>{inner}</{tag}>"
        if kind == "form":
            return f'<form{self.attr("notice", 0.3)}><label>{self.words(2)}</label><input name="q"><button>{self.words(1)}</button>' + (self.para(False) if r.random() < 0.4 else "") + "<select><option>" + self.words(1) + "</option></select></form>"
        if kind == "comments":
            tag = r.choice(("section", "div", "ul", "ol"))
            item = "li" if tag in ("ul", "ol") else r.choice(("div", "article", "p"))
            inner = "".join(f"<{item}{self.attr('comments', 0.5)}>{self.para(False) if item != 'p' else self.words(self.length())}</{item}>" for _ in range(r.randint(1, 6)))
            return f"<{tag}{self.attr('comments', 1)}>{self.para(False, 'h3') if r.random() < 0.4 and tag in ('section', 'div') else ''}{inner}</{tag}>"
        tag = r.choice(("div", "div", "p", "section", "aside", "span"))
        inner = self.words(self.length()) if tag in ("p", "span") or r.random() < 0.6 else "".join(self.para(False) for _ in range(r.randint(1, 2)))
        tag = "div" if tag == "span" else tag
        return f"<{tag}{self.attr(kind, 1)}>{inner}</{tag}>"

    def page(self) -> str:
        r = self.r
        blocks = self.article_blocks()
        for kind in ("ad", "share", "aside", "form", "notice", "comments"):
            if r.random() < 0.15:
                blocks.insert(r.randint(1, len(blocks)), self.junk(kind))
        title = self.para(True, "h1")
        head = f"<header>{title}</header>" if r.random() < 0.2 else title
        inner = (head if r.random() < 0.85 else "") + "".join(blocks)
        if r.random() < 0.6:
            main = f"<article{self.attr('main', 0.3)}>{inner}</article>"
            if r.random() < 0.3:
                main = f"<main>{main}</main>"
        else:
            main = f"<{(t := r.choice(('div', 'div', 'main', 'section')))}{self.attr('main', 1)}>{inner}</{t}>"
        before = [self.junk(k) for k in ("header", "nav", "notice", "ad", "form", "share") if r.random() < 0.45]
        after = [self.junk(k) for k in ("aside", "comments", "ad", "notice", "share", "nav", "form", "footer") if r.random() < 0.4]
        r.shuffle(before)
        body = "".join(before) + main + "".join(after)
        if r.random() < 0.3:
            body = f'<div{self.attr("main", 0.2)}>{body}</div>'
        if r.random() < 0.15:  # a fragment, as some crawls keep them
            return body if r.random() < 0.5 else main
        script = "<script>var t='</p>';</script>" if r.random() < 0.5 else ""
        return f"<!DOCTYPE html><html><head><title>{self.words(4)}</title><style>p{{}}</style>{script}</head><body>{body}{script}</body></html>"


def labelled_pages(n: int, seed: int = 11) -> list[str]:
    return [PageWriter(seed * 100_003 + i).page() for i in range(n)]
