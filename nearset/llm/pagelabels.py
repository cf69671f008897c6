"""Labelled pages to train the extractor on: pages drawn from a grammar of layouts, with the label of every block.

No table holds labelled pages, so that they are made: each page mixes an article (under differing tags,
classes or none) with menus, headers, footers, sidebars, notices, adverts, forms and reader comments, some of
them inside the article's element. Words are random syllables, so that nothing but structure and the shape
of texts can be learned. The same seed gives the same pages.
"""

from __future__ import annotations

import random

#: Names that sites give to the elements of each kind.
NAMES = {
    "menu": "nav navbar navigation menu breadcrumb breadcrumbs topnav mainmenu tabs pagination pager toc".split(),
    "header": "header masthead topbar site-header banner-top branding logo site-title toolbar".split(),
    "footer": "footer site-footer bottom copyright colophon legal imprint credits".split(),
    "sidebar": "sidebar side rail widget related recommended more-stories popular trending teaser tags".split(),
    "notice": "notice cookie cookies consent alert banner message warning gdpr popup modal overlay paywall disclaimer".split(),
    "advert": "ad ads advert advertisement adsense sponsor sponsored promo promotion dfp outbrain taboola".split(),
    "form": "form newsletter subscribe signup login search searchbox contact feedback".split(),
    "comments": "comments comment comment-list replies reply discussion responses disqus respond".split(),
    "share": "share social sharing follow buttons toolbox".split(),
    "article": "article content main-content post entry entry-content article-body story body-text text post-body page-content".split(),
}
TAGS = {"menu": "nav", "header": "header", "footer": "footer", "sidebar": "aside", "form": "form"}


class Maker:
    def __init__(self, seed: int):
        self.r = random.Random(seed)
        self.out: list[str] = []
        self.labels: list[int] = []

    def word(self) -> str:
        return "".join(self.r.choice("th er on an re he in ed nd ha at en es of or nt ea ti to it st io le is ou ar as de rt ve".split()) for _ in range(self.r.randint(1, 4)))

    def words(self, low: int, high: int) -> str:
        return " ".join(self.word() for _ in range(self.r.randint(low, high)))

    def sentence(self) -> str:
        s = self.words(1, 18)
        if self.r.random() < 0.3:
            s = s.replace(" ", ", ", 1)
        return s.capitalize() + self.r.choice("...?!;")[0]

    def prose(self, low: int = 1, high: int = 8) -> str:
        text = " ".join(self.sentence() for _ in range(self.r.randint(low, high)))
        if self.r.random() < 0.2:
            text = text.replace(" ", " &amp; ", 1)
        if self.r.random() < 0.1:
            text = text.replace(" ", self.r.choice((" | ", " &middot; ", " %% ", " &copy; ")), self.r.randint(1, 30))
            text = text[: self.r.choice((-1, len(text)))]
        if self.r.random() < 0.2:
            text = text.replace(" ", f' <a href="/{self.word()}">{self.word()}</a> ', 1)
        return text

    def put(self, tag: str, text: str, label: int, attrs: str = "") -> None:
        close = "" if tag in ("p", "li") and self.r.random() < 0.2 else f"</{tag}>"
        if text.strip():
            self.labels.append(label)
        self.out.append(f"<{tag}{attrs}>{text}{close}")

    def link(self) -> str:
        return f'<a href="/{self.word()}">{self.words(1, 4).capitalize()}</a>'

    def named(self, kind: str) -> tuple[str, str]:
        """Tag and attributes of an element of a kind; sections that have a tag of their own may have no name."""
        own = TAGS.get(kind)
        tag = own if own and self.r.random() < 0.6 else self.r.choice(("div", "section", "div"))
        if tag == own and self.r.random() < 0.5:
            return tag, ""
        name = self.r.choice(NAMES[kind])
        return tag, f' {self.r.choice(("class", "class", "id"))}="{name}{self.r.choice(("", "", " box", " wrap-" + str(self.r.randint(1, 9))))}"'

    def part(self, kind: str) -> None:
        r = self.r
        tag, attrs = self.named(kind)
        self.out.append(f"<{tag}{attrs}>")
        if kind in ("menu", "sidebar", "share") and r.random() < 0.8:
            if r.random() < 0.4:
                self.put(r.choice(("h3", "h4", "div")), self.words(1, 4), 0)
            self.out.append("<ul>")
            for _ in range(r.randint(2, 8)):
                self.put("li", self.link(), 0)
            self.out.append("</ul>")
        elif kind == "comments":
            if r.random() < 0.6:
                self.put(r.choice(("h2", "h3")), self.words(1, 3), 0)
            for _ in range(r.randint(1, 4)):
                self.out.append('<div class="comment">' if r.random() < 0.6 else "<div>")
                self.put(r.choice(("p", "div", "cite")), self.words(1, 3), 0)
                self.put("p", self.prose(1, 4), 0)
                self.out.append("</div>")
        elif kind == "form":
            self.out.append("<form>" if tag != "form" else "")
            for _ in range(r.randint(1, 3)):
                self.put("div", f"<label>{self.words(1, 4)}</label> <input>", 0)
            self.put("button", self.words(1, 2), 0)
            self.out.append("</form>" if tag != "form" else "")
        elif kind == "header":
            self.put(r.choice(("h1", "div", "p")), r.choice((self.link(), self.words(1, 4))), 0)
            if r.random() < 0.4:
                self.put("p", self.words(2, 8), 0)
        elif kind == "footer":
            self.put(r.choice(("p", "div")), r.choice(("&copy; ", "&copy; 2020 ", "")) + self.words(1, 5) + r.choice((" &middot; ", " | ", " ")) + r.choice((self.prose(1, 1), self.words(1, 4), self.link())), 0)
            if r.random() < 0.4:
                self.put("p", " | ".join(self.link() for _ in range(r.randint(2, 4))), 0)
        else:
            for _ in range(r.randint(1, 2)):
                self.put(r.choice(("p", "div")), self.prose(1, 3), 0)
        self.out.append(f"</{tag}>")

    def article(self) -> None:
        r = self.r
        tag, attrs = ("article", "") if r.random() < 0.45 else ("main", "") if r.random() < 0.2 else ("div", f' class="{r.choice(NAMES["article"])}"') if r.random() < 0.85 else ("div", "")
        self.out.append(f"<{tag}{attrs}>")
        if r.random() < 0.85:
            self.put(r.choice(("h1", "h1", "h2")), self.words(1, 10).capitalize(), 1)
        for _ in range(r.randint(1, 14)):
            x = r.random()
            if x < 0.72:
                self.put("p", ("<b>" + self.sentence() + "<br>") if r.random() < 0.08 else self.prose(), 1)
            elif x < 0.78:
                self.put(r.choice(("h2", "h3")), self.words(1, 6).capitalize(), 1)
            elif x < 0.83:
                self.out.append("<ul>")
                for _ in range(r.randint(1, 5)):
                    self.put("li", r.choice((self.words(1, 6), self.prose(1, 2))), 1)
                self.out.append("</ul>")
            elif x < 0.87:
                self.put(r.choice(("blockquote", "pre", "figcaption", "td")), self.prose(1, 3), 1)
            else:
                self.part(r.choice(("advert", "advert", "share", "sidebar", "form", "notice")))
        if r.random() < 0.15:
            self.part(r.choice(("comments", "share", "footer")))
        self.out.append(f"</{tag}>")

    def page(self) -> tuple[str, list[int]]:
        r = self.r
        self.out.append(f"<!DOCTYPE html><html><head><title>{self.words(1, 6)}</title><style>p{{margin:0}}</style><script>var a='</p>';</script></head><body>")
        for kind, share in (("notice", 0.3), ("header", 0.5), ("menu", 0.8), ("advert", 0.5), ("form", 0.2)):
            if r.random() < share:
                self.part(kind)
        wrapped = r.random() < 0.3
        self.out.append('<div class="wrapper">' if wrapped else "")
        if r.random() < 0.2:
            self.part("sidebar")
        self.article()
        for kind, share in (("advert", 0.3), ("share", 0.2), ("comments", 0.4), ("sidebar", 0.4), ("form", 0.25)):
            if r.random() < share:
                self.part(kind)
        self.out.append("</div>" if wrapped else "")
        for kind, share in (("footer", 0.8), ("notice", 0.15)):
            if r.random() < share:
                self.part(kind)
        self.out.append("</body></html>")
        return "".join(self.out), self.labels


def labelled_pages(n: int, seed: int = 7) -> list[tuple[str, list[int]]]:
    return [Maker(seed * 1_000_003 + i).page() for i in range(n)]
