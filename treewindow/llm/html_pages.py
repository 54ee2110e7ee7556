"""Labelled pages for training: layouts of many kinds, drawn from a seeded generator, whose main blocks are known."""

from __future__ import annotations

import random

#: Fixed words: names that sites give to their parts.
MENU = "menu navbar nav navigation topbar breadcrumb breadcrumbs links toolbar tabs".split()
ADS = "ad ads advert advertisement banner sponsored promo promotion sponsor".split()
NOTICE = "notice cookie cookies consent alert warning popup modal newsletter subscribe gdpr message overlay paywall disclaimer".split()
SIDE = "sidebar side widget related recommended popular trending tags archive share social sharing author bio rail".split()
TALK = "comments comment replies reply discussion responses respond thread reader feedback disqus".split()
FOOT = "footer foot copyright legal bottom credits colophon".split()
HEAD = "header masthead top branding logo site".split()
BODY = "content main article post entry story text body page wrapper container article-body post-content entry-content main-content".split()


class Pages:
    def __init__(self, seed: int):
        self.r = random.Random(seed)
        self.syllables = ["".join(self.r.choice("bcdfghjklmnpqrstvwzäéñ") + self.r.choice("aeiouáöü") for _ in range(self.r.randint(1, 2))) for _ in range(300)]

    def words(self, n: int) -> str:
        said = ["".join(self.r.choice(self.syllables) for _ in range(self.r.randint(1, 2))) for _ in range(n)]
        if said and self.r.random() < 0.8:
            said[0] = said[0].capitalize()
        for i in range(6, n, 9):
            said[i - 1] += self.r.choice([",", ".", ".", ""])
        if self.r.random() < 0.1:
            said = [w + self.r.choice(["***", "!!", "&amp;&amp;", "$$$"]) for w in said]
        return " ".join(said) + self.r.choice([".", ".", "", "?"])

    def one(self) -> list[tuple[str, bool]]:
        """Pieces of a page; the text of a piece marked true is main text."""
        r, out = self.r, []
        out.append((f'<!DOCTYPE html><html lang="{r.choice(["en", "de", "fr"])}"><head><title>{self.words(5)}</title><style>p{{}}</style></head><body>', False))
        before, after = [self.menu, self.ad, self.notice, self.head], [self.side, self.talk, self.foot, self.ad, self.notice, self.form]
        for part in r.sample(before, r.randint(1, 4)):
            part(out)
        wraps = r.randint(0, 2)
        for _ in range(wraps):
            out.append((f'<div class="{r.choice(["wrapper", "container", "row", "page", "layout", "col"])}">', False))
        if r.random() < 0.3:
            self.side(out)
        self.article(out)
        for part in r.sample(after, r.randint(1, 5)):
            part(out)
        out.append(("</div>" * (wraps if r.random() < 0.8 else 0), False))
        if r.random() < 0.7:
            out.append(("</body></html>", False))
        return out

    def article(self, out: list) -> None:
        r = self.r
        tag, names = r.choice([("article", ""), ("article", ""), ("article", "post"), ("main", ""), ("section", r.choice(BODY)), ("div", r.choice(BODY))])
        out.append((f'<{tag}{f" class={chr(34)}{names}{chr(34)}" if names else ""}>', False))
        out.append((f"<h1>{self.words(r.randint(2, 9))}</h1>", True))
        for _ in range(r.choice([1, 2, 3, 5, 8, 14])):
            kind = r.random()
            if kind < 0.72:
                n = r.choice([1, 2, 4, 12, 25, 60, 120])
                out.append((r.choice(["<p>", "<p>", "<p><b>"]) + self.words(n) + r.choice(["</p>", "</p>", "</p>", "<br>", ""]), True))
            elif kind < 0.78:
                out.append((f'<p>{self.words(8)} <a href="/x">{self.words(3)}</a> {self.words(6)}</p>', True))
            elif kind < 0.86:
                out.append((f"<h2>{self.words(r.randint(1, 6))}</h2>", True))
            elif kind < 0.92:
                out.append((f"<ul><li>{self.words(5)}</li><li>{self.words(9)}</li></ul>", True))
            elif kind < 0.96:
                out.append((f"<blockquote>{self.words(20)}</blockquote>", True))
            else:
                out.append((f"<table><tr><td>{self.words(2)}</td><td>{self.words(3)}</td></tr></table>", True))
            if r.random() < 0.06:
                r.choice([self.ad, self.side, self.notice, self.form])(out)
        out.append((f"</{tag}>" if r.random() < 0.93 else "", False))

    def menu(self, out: list) -> None:
        r = self.r
        items = "".join(f'<li><a href="/{i}">{self.words(r.randint(1, 2))}</a></li>' for i in range(r.randint(3, 8)))
        out.append((r.choice([f"<nav><ul>{items}</ul></nav>", f'<ul class="{r.choice(MENU)}">{items}</ul>', f'<div class="{r.choice(MENU)}"><ul>{items}</ul></div>', f'<div id="{r.choice(MENU)}">{items.replace("<li>", "").replace("</li>", " | ")}</div>']), False))

    def _box(self, out: list, names: list[str], tags: list[str], inner: str) -> None:
        tag = self.r.choice(tags)
        key = self.r.choice(["class", "class", "id"])
        value = self.r.choice(names) + self.r.choice(["", "", "-box", "_1", " clearfix"])
        out.append((f'<{tag} {key}="{value}">{inner}</{tag}>', False))

    def ad(self, out: list) -> None:
        inner = self.words(self.r.choice([3, 8, 15, 40]))
        self._box(out, ADS, ["div", "div", "aside", "section", "p"], self.r.choice([inner, f"<p>{inner}</p>", f'<a href="/buy">{inner}</a>']))

    def notice(self, out: list) -> None:
        inner = self.words(self.r.choice([5, 12, 30]))
        self._box(out, NOTICE, ["div", "div", "section", "aside", "p"], self.r.choice([inner, f"<p>{inner}</p>", f"<p>{inner}</p><button>{self.words(1)}</button>"]))

    def side(self, out: list) -> None:
        inner = f"<h3>{self.words(2)}</h3>" + "".join(f"<p>{self.words(self.r.choice([3, 10, 40]))}</p>" for _ in range(self.r.randint(1, 3)))
        if self.r.random() < 0.5:
            out.append((f"<aside>{inner}</aside>", False))
        else:
            self._box(out, SIDE, ["div", "aside", "section", "ul"], inner)

    def talk(self, out: list) -> None:
        inner = f"<h3>{self.words(2)}</h3>" + "".join(f'<div class="comment"><p>{self.words(2)}</p><p>{self.words(self.r.choice([5, 20, 50]))}</p></div>' for _ in range(self.r.randint(1, 4)))
        self._box(out, TALK, ["div", "section", "ol", "aside"], inner)

    def form(self, out: list) -> None:
        out.append((f'<form action="/s"><p>{self.words(5)}</p><label>{self.words(2)}</label><input name="q"><button>{self.words(1)}</button></form>', False))

    def head(self, out: list) -> None:
        inner = self.r.choice([f"<h1>{self.words(3)}</h1>", f"<p>{self.words(4)}</p>", f'<a href="/">{self.words(2)}</a>'])
        if self.r.random() < 0.6:
            out.append((f"<header>{inner}</header>", False))
        else:
            self._box(out, HEAD, ["div"], inner)

    def foot(self, out: list) -> None:
        inner = self.r.choice(["&copy; ", ""]) + self.words(self.r.choice([4, 12, 25]))
        if self.r.random() < 0.6:
            out.append((f"<footer>{inner}</footer>", False))
        else:
            self._box(out, FOOT, ["div", "section"], f"<p>{inner}</p>")


def labelled_pages(n: int, seed: int = 11) -> list[list[tuple[str, bool]]]:
    pages = Pages(seed)
    return [pages.one() for _ in range(n)]
