"""Pages made up for training: every block of text is known to be article or not. Layouts, names and lengths vary."""

from __future__ import annotations

import random

#: Names that class and id attributes of articles and of other parts commonly hold.
GOOD = "article content post entry story main body text".split()
MENU = "nav menu navbar navigation breadcrumb tabs toolbar pagination".split()
HEAD = "header masthead top logo branding title-bar".split()
FOOT = "footer bottom copyright legal colophon credits".split()
SIDE = "sidebar aside related widget recommended trending popular rail".split()
ADS = "ad ads advert advertisement sponsor sponsored promo banner".split()
NOTE = "cookie notice consent gdpr alert popup modal banner newsletter subscribe".split()
TALK = "comments comment replies discussion responses disqus".split()
SHARE = "share social follow buttons tools".split()
IN, OUT = "\ue000", "\ue001"  # marks of the training text: each word of an article bears the first


class Maker:
    def __init__(self, seed: int):
        self.r = random.Random(seed)

    def word(self) -> str:
        return "".join(self.r.choice(("ta", "re", "no", "li", "mo", "es", "ing", "de", "ver", "é", "ö")) for _ in range(self.r.randint(1, 4)))

    def sentence(self, lo: int = 3, hi: int = 20) -> str:
        return " ".join(self.word() for _ in range(self.r.randint(lo, hi))).capitalize() + self.r.choice((".", ".", ".", "?", "!", ""))

    def prose(self, good: bool, lo: int = 1, hi: int = 6) -> str:
        mark = IN if good else OUT
        out = " ".join(self.sentence() for _ in range(self.r.randint(lo, hi)))
        out = " ".join(mark + w for w in out.split())
        if self.r.random() < 0.25:
            words = out.split()
            k = self.r.randrange(len(words))
            words[k] = self.r.choice(('<a href="/x">{}</a>', "<b>{}</b>", "<em>{}</em>", "<span>{}</span>", "{}<br>", "<b>{}")).format(words[k])
            out = " ".join(words)
        return out

    def attr(self, names: list[str], chance: float = 0.8) -> str:
        if self.r.random() > chance:
            return ""
        name = self.r.choice(names)
        if self.r.random() < 0.4:
            name = self.r.choice(("site-{}", "{}-box", "page-{}", "{}1", "the {}", "{}-inner")).format(name)
        return f' {self.r.choice(("class", "id"))}="{name}"'

    def links(self, n: int) -> str:
        own = "".join(f'<li><a href="/{i}">{OUT}{self.word()}</a>' + self.r.choice(("</li>", "")) for i in range(n))
        return f"<ul>{own}</ul>" if self.r.random() < 0.7 else self.r.choice((" | ", " ", " &middot; ")).join(f'<a href="#">{OUT}{self.word()}</a>' for _ in range(n))

    def plain(self, tag_choices: tuple[str, ...], names: list[str], inner: str) -> str:
        tag = self.r.choice(tag_choices)
        sure = tag in ("nav", "footer", "header", "aside", "form", "article", "main")
        return f"<{tag}{self.attr(names, 0.5 if sure else 1.0)}>{inner}</{tag}>"

    def paragraphs(self, good: bool, lo: int, hi: int) -> str:
        out = []
        for _ in range(self.r.randint(lo, hi)):
            kind = self.r.random()
            if kind < 0.72:
                out.append(f"<p>{self.prose(good)}" + self.r.choice(("</p>", "</p>", "</p>\n", "")))
            elif kind < 0.8:
                h = self.r.choice(("h2", "h3"))
                out.append(f"<{h}>{self.prose(good, 1, 1)}</{h}>")
            elif kind < 0.86:
                kind = self.r.choice(("ul", "ol"))
                out.append(f"<{kind}>" + "".join(f"<li>{self.prose(good, 1, 2)}</li>" for _ in range(self.r.randint(2, 6))) + f"</{kind}>")
            elif kind < 0.9:
                out.append(f"<blockquote>{self.prose(good, 1, 3)}</blockquote>")
            elif kind < 0.93:
                out.append(f"<pre>{self.prose(good, 1, 3)}</pre>")
            elif kind < 0.96:
                out.append("<table>" + "".join("<tr>" + "".join(f"<td>{self.prose(good, 1, 1)}</td>" for _ in range(3)) + "</tr>" for _ in range(self.r.randint(1, 4))) + "</table>")
            else:
                out.append(f"<figure><img src=x><figcaption>{self.prose(good, 1, 1)}</figcaption></figure>")
        return "".join(out)

    def other(self) -> str:
        """A part that is not article."""
        p, r = self.plain, self.r
        kind = r.randrange(9)
        if kind == 0:
            return p(("nav", "div", "ul", "section"), MENU, self.links(r.randint(2, 12)))
        if kind == 1:
            return p(("header", "div"), HEAD, f"<h1>{self.prose(False, 1, 1)}</h1>" * r.randint(0, 1) + f"<p>{self.prose(False, 1, 1)}</p>" + self.links(r.randint(0, 4)))
        if kind == 2:
            return p(("footer", "div"), FOOT, r.choice(("&copy; ", "")) + self.prose(False, 1, 3) + self.links(r.randint(0, 6)))
        if kind == 3:
            return p(("aside", "div", "section"), SIDE, f"<h3>{self.prose(False, 1, 1)}</h3>" + r.choice((self.links(r.randint(2, 8)), self.paragraphs(False, 1, 4))))
        if kind == 4:
            return p(("div", "section", "aside", "p"), ADS, self.prose(False, 1, 3))
        if kind == 5:
            return p(("div", "section", "aside"), NOTE, self.prose(False, 1, 3) + "<button>OK</button>")
        if kind == 6:
            talk = "".join(p(("div", "li", "article"), TALK, f"<b>{OUT}{self.word()}</b>" + f"<p>{self.prose(False, 1, 5)}</p>") for _ in range(r.randint(1, 6)))
            return p(("div", "section", "ol", "aside"), TALK, f"<h3>{self.prose(False, 1, 1)}</h3>" + talk)
        if kind == 7:
            return p(("form", "form", "div"), ["form", "search", "login", "signup"], f"<label>{self.prose(False, 1, 1)}</label><input name=q><button>Go</button>" + f"<p>{self.prose(False, 1, 2)}</p>" * r.randint(0, 1))
        return p(("div", "ul"), SHARE, self.links(r.randint(2, 5)))

    def page(self) -> str:
        r = self.r
        title = f"<h1>{self.prose(True, 1, 1)}</h1>" if r.random() < 0.8 else ""
        inner = self.paragraphs(True, 1, 14)
        if r.random() < 0.4:
            cut = inner.find("<p>", r.randrange(max(1, len(inner))))
            if cut > 0 and inner.rfind("<table", 0, cut) <= inner.rfind("</table", 0, cut):
                inner = inner[:cut] + self.other() + inner[cut:]
        kind = r.random()
        if kind < 0.4:
            main = self.plain(("article", "article", "main"), GOOD, title + inner)
        elif kind < 0.8:
            main = self.plain(("div", "section", "article", "td"), GOOD, title + inner)
        elif kind < 0.92:
            main = f"<main{self.attr(GOOD, 0.3)}>{title}" + self.plain(("div", "article", "section"), GOOD, inner) + "".join(self.other() for _ in range(r.randint(0, 2))) + "</main>"
        else:
            main = f"<div>{title}{inner}</div>"
        before, after = [self.other() for _ in range(r.randint(0, 4))], [self.other() for _ in range(r.randint(0, 4))]
        body = "".join(before) + main + "".join(after)
        for _ in range(r.randint(0, 2)):
            body = f'<div{self.attr(["wrapper", "container", "page", "site", "row", "col"], 0.7)}>{body}</div>'
        return f"<!DOCTYPE html><html><head><title>x</title><style>p{{}}</style></head><body>{body}</body></html>"


def pages(n: int, seed: int = 13) -> list[str]:
    """n pages; each word of text begins with IN or OUT."""
    maker = Maker(seed)
    return [maker.page() for _ in range(n)]
