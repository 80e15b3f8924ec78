"""The small labelled table of operator 7: pages in common shapes, with ``keep`` on the elements of the main text.

Pages are put together from parts by a seeded generator: two sets of shapes, one to train on and one held out. Parts
come named (class, id, semantic element) and unnamed, so that names alone don't tell main text from the rest.
"""

from __future__ import annotations

import random

_WORDS = "river stone window letter garden winter market signal harbour method season bridge paper engine valley number answer table field morning under after while because many small early often near along about which their other every never between again open quiet first second long known made found given".split()


class Parts:
    """Pieces of pages; every call draws anew."""

    def __init__(self, seed: int):
        self.r = random.Random(seed)

    def prose(self, n: int, stop: str | None = None) -> str:
        out, left = [], n
        while left > 0:
            k = min(left, self.r.randint(4, 18))
            out.append(" ".join(self.r.choice(_WORDS) for _ in range(k)).capitalize())
            left -= k
        return ". ".join(out) + (self.r.choice([".", ".", ".", "!", "?", ""]) if stop is None else stop)

    def title(self, low: int = 2, high: int = 10) -> str:
        return self.prose(self.r.randint(low, high), "")

    def link(self, low: int = 1, high: int = 4) -> str:
        return f'<a href="/{self.r.randint(1, 999)}">{self.title(low, high)}</a>'

    def chance(self, p: float) -> bool:
        return self.r.random() < p

    def length(self) -> int:
        return self.r.choice([1, 1, 2, 3, 4, 6, 9, 12, 16, 20, 25, 30, 40, 55, 70, 90, 120])

    def paragraph(self) -> str:
        text = self.prose(self.length())
        if self.chance(0.15):
            text += f" {self.link()} {self.prose(self.r.randint(2, 20))}"
        if self.chance(0.1):
            text = f"<b>{text}</b>"
        return f"<p>{text}</p>" if self.chance(0.9) else f"<p>{text}"

    def piece(self) -> str:
        """Something inside a main text."""
        kind = self.r.random()
        if kind < 0.6:
            return self.paragraph()
        if kind < 0.62:  # words of notices stand in main texts, too
            return f"<p>{self.r.choice(['All rights reserved.', 'Accept cookies.', 'Copyright law.', 'Sign up. Follow the terms.', 'Comments close.', f'&copy; {self.prose(9)}'])}</p>"
        if kind < 0.7:
            return f"<div>{self.prose(self.r.randint(12, 80))}</div>"
        if kind < 0.8:
            return f"<h{(k := self.r.randint(2, 3))}>{self.title()}</h{k}>"
        if kind < 0.9:
            items = "".join(f"<li>{self.prose(self.r.randint(1, 15))}{' ' + self.link() if self.chance(0.15) else ''}</li>" for _ in range(self.r.randint(2, 7)))
            return f"<ul>{items}</ul>"
        if kind < 0.94:
            cells = "".join("<tr>" + "".join(f"<td>{self.r.choice([self.title(1, 3), str(self.r.randint(1, 9999)), self.prose(8)])}</td>" for _ in range(3)) + "</tr>" for _ in range(self.r.randint(2, 4)))
            return f"<table>{cells}</table>"
        if kind < 0.97:
            return f"<blockquote>{self.prose(self.r.randint(5, 40))}</blockquote>"
        return f"<figure><img src='x.png'><figcaption>{self.prose(self.r.randint(3, 14))}</figcaption></figure>"

    def body(self, pieces: int | None = None) -> str:
        n = pieces or self.r.choice([1, 2, 3, 4, 6, 8, 10, 14])
        return "".join([f"<h1>{self.title(1, 14)}</h1>", f"<p>{self.prose(self.r.randint(20, 90))}</p>", *(self.piece() for _ in range(n))])

    # boilerplate

    def links(self, low: int = 3, high: int = 9) -> str:
        n = self.r.randint(low, high)
        if self.chance(0.6):
            return "<ul>" + "".join(f"<li>{self.link()}</li>" for _ in range(n)) + "</ul>"
        return "<div>" + self.r.choice([" ", " | ", " &middot; "]).join(self.link(1, 2) for _ in range(n)) + "</div>"

    def nav(self, named: bool = True) -> str:
        if not named:
            return self.links()
        return self.r.choice(["<nav>{}</nav>", "<div id='menu'>{}</div>", "<div class='navbar top'>{}</div>", "<div role='navigation'>{}</div>"]).format(self.links())

    def site_header(self) -> str:
        inner = self.r.choice([f"<h1>{self.title(1, 3)}</h1>", f"<p>{self.title(2, 6)}</p>", f"<div>{self.title(1, 3)}</div>"])
        return self.r.choice(["<header>{}</header>", "<div class='site-header'>{}</div>", "<div id='masthead'>{}</div>"]).format(inner + self.links(2, 5))

    def ad(self, named: bool = True) -> str:
        if named:
            inner = self.r.choice([self.prose(self.r.randint(3, 30)), f"<p>{self.prose(self.r.randint(6, 30))}</p>", f'<a href="/buy"><div>{self.prose(self.r.randint(4, 20))}</div></a>'])
            return f"<div class='{self.r.choice(['ad', 'advert', 'banner', 'sponsored box', 'promo'])}'>{inner}</div>"
        return self.r.choice(["<div>Advertisement</div>", "<div>Sponsored</div>", f'<a href="/buy"><div>{self.prose(self.r.randint(4, 25))}</div></a>', f'<div><a href="/buy">{self.prose(self.r.randint(4, 25))}</a></div>', f'<p><a href="/buy">{self.title(3, 12)}</a></p>'])

    def notice(self, named: bool = True) -> str:
        text = self.r.choice(["We use cookies to improve this site", "This site uses cookies", self.prose(self.r.randint(6, 25))])
        if named:
            return f"<div class='{self.r.choice(['cookie-notice', 'consent', 'gdpr-banner', 'alert'])}'>{text} {self.link()}</div>"
        return self.r.choice(["<div>Accept all and close</div>", "<div>We use cookies. By staying you accept our cookie policy.</div>", "<div>This site uses cookies <a href='/p'>Privacy policy</a></div>", "<p>Accept cookies and close</p>"])

    def footer(self, named: bool = True) -> str:
        name = self.title(1, 3)
        year = self.r.randint(1999, 2030)
        text = self.r.choice([f"&copy; {name}", f"&copy; {year} {name} {self.prose(self.r.randint(2, 16))}", f"Copyright {year} {name}. All rights reserved", f"Copyright {year} {name}. All rights reserved. {self.link()} {self.link()}", f"{self.link()} {self.link()} {self.link()}"])
        if named:
            extra = f"<p>{self.prose(self.r.randint(3, 25))}</p>" if self.chance(0.4) else ""
            return self.r.choice(["<footer>{}</footer>", "<div class='footer'>{}</div>", "<footer><div>{}</div></footer>"]).format(self.r.choice([text + extra, text, self.prose(self.r.randint(5, 25))]))
        return self.r.choice(["<div>{}</div>", "<p>{}</p>", "<table><tr><td>{}</td></tr></table>"]).format(text)

    def sidebar(self, named: bool = True) -> str:
        if named:
            inner = f"<h3>{self.title(1, 4)}</h3>{self.links()}" + (f"<p>{self.prose(self.r.randint(8, 40))}</p>" if self.chance(0.5) else "")
            return self.r.choice(["<aside>{}</aside>", "<div class='sidebar'>{}</div>", "<div id='right-sidebar'>{}</div>", "<div class='widget'>{}</div>"]).format(inner)
        return f"<div><h3>{self.title(1, 3)}</h3>{self.links()}</div>" if self.chance(0.3) else f"<div>{self.links()}</div>"

    def comments(self) -> str:
        one = lambda: f"<p>{self.prose(self.r.randint(2, 60))}</p>"
        n = self.r.randint(1, 6)
        shape = self.r.choice(["section", "list", "articles"])
        if shape == "section":
            return f"<section class='comments'><h3>{self.r.choice(['Comments', self.title(1, 3)])}</h3>{''.join(one() for _ in range(n))}</section>"
        if shape == "list":
            return f"<ol class='commentlist'>{''.join(f'<li>{one()}</li>' for _ in range(n))}</ol>"
        return f"<div id='comments'>{''.join(f'<article class=comment>{one()}</article>' for _ in range(n))}</div>"

    def form(self) -> str:
        return f"<form><label>{self.title(1, 3)}</label><input name='q'><p>{self.prose(self.r.randint(3, 18))}</p><button>Send</button></form>"

    def share(self, named: bool = True) -> str:
        inner = f"{self.r.choice(['Share this', 'Share', 'Follow'])} {self.link(1, 1)} {self.link(1, 1)} {self.link(1, 1)}"
        return f"<div class='share-buttons'>{inner}</div>" if named else f"<div>{inner}</div>"

    def label(self) -> str:
        """A few words without a name: a date, a slogan, a path."""
        return self.r.choice(["<div>{}</div>", "<div><b>{}</b></div>", "<p>{}</p>", "<table><tr><td>{}</td></tr></table>"]).format(self.title(1, 6))

    def related(self, named: bool = True) -> str:
        inner = f"<h4>{self.r.choice(['Related', 'Read more', self.title(1, 3)])}</h4>{self.links(2, 6)}"
        return f"<div class='{self.r.choice(['related-posts', 'recommended'])}'>{inner}</div>" if named else self.links(2, 6)

    def around(self, main: str, named: bool) -> str:
        """A page's parts before and after its main part."""
        some = lambda p, part: part if self.chance(p) else ""
        before = [some(0.3, self.notice(named)), some(0.5, self.site_header()) if named else "", some(0.8, self.nav(named)), some(0.4, self.ad(named)), some(0.15, self.form()), some(0.4, self.label() + self.links()) if not named else ""]
        after = [some(0.3, self.share(named)), some(0.4, self.related(named)), some(0.4, self.links() + self.label()) if not named else "", some(0.4, self.comments()), some(0.4, self.sidebar(named)), some(0.25, self.ad(named)), some(0.2, self.form()), some(0.85, self.footer(named)), some(0.2, self.notice(named))]
        return "".join(before) + main + "".join(after)

    def inside(self, named: bool) -> str:
        """A marked main text, at times broken by parts that don't belong to it."""
        if self.chance(0.6):
            return f"<div keep=1>{self.body()}</div>"
        other = self.r.choice([self.ad, self.share, self.related])(named)
        return f"<div keep=1>{self.body()}</div>{other}<div keep=1>{''.join(self.piece() for _ in range(self.r.randint(1, 6)))}</div>"


def _train_page(p: Parts) -> str:
    named = p.chance(0.6)
    text = p.inside(named)
    main = p.r.choice(
        [
            f"<article>{text}</article>",
            f"<article keep=1>{p.body()}</article>",
            f"<main>{text}{p.comments() if p.chance(0.3) else ''}</main>",
            f"<div class='post-content'>{text}</div>",
            f"<div id='content'>{text}{p.sidebar(named) if p.chance(0.4) else ''}</div>",
            f"<div>{text}</div>",
            text,
            f"<table><tr><td>{p.links()}</td><td>{text}</td></tr></table>",
            f"<article><header keep=1><h1>{p.title()}</h1></header>{text}</article>",
        ]
    )
    page = p.around(main, named)
    body = p.r.choice(["<body>{}</body>", "<body class='page with-sidebar'>{}</body>", "<body class='home'><div id='wrapper'>{}</div></body>", "<body><form id='aspnetForm'>{}</form></body>", "<body><div class='search-layout'>{}</div></body>"])
    return body.format(page)


def _held_out_page(p: Parts) -> str:
    """Shapes that the tree never saw."""
    named = p.chance(0.5)
    text = p.inside(named)
    main = p.r.choice(
        [
            f"<div class='entry'><header class='entry-header' keep=1><h1>{p.title()}</h1></header>{text}<footer class='entry-footer'>{p.link()} {p.link()}</footer></div>",
            f"<section role='main'>{text}{p.form()}</section>",
            f"<center><table><tr><td>{text}</td><td>{p.links()}</td></tr></table></center>",
            f"<article class='story has-comments'>{text}</article>",
            f"<div class='no-sidebar layout'><article>{text}{p.sidebar(True)}</article></div>",
        ]
    )
    page = p.around(main, named)
    return p.r.choice(["<html><body class='single post-template with-footer'>{}</body></html>", "<body><div class='container'><div class='row'>{}</div></div></body>", "<body><form action='/'>{}</form></body>"]).format(page)


def labelled_pages(n: int = 500, seed: int = 7) -> list[str]:
    """Pages to train on."""
    p = Parts(seed)
    return [_train_page(p) for _ in range(n)]


def held_out_pages(n: int = 200, seed: int = 1001) -> list[str]:
    """Pages of other shapes, to judge the tree by."""
    p = Parts(seed)
    return [_held_out_page(p) for _ in range(n)]
