"""Pages with known labels, made by rule, to train the block labeller on.

Each page puts an article into one of many layouts, among menus, headers, sidebars, notices, adverts, forms, reader comments and
footers under varied tags and class names, in pseudo-words of varied scripts; some pages are cut off or leave tags open."""

from __future__ import annotations

import random

#: Invisible: opens the text of article blocks, and is taken out before a model sees them.
MARK = "⁣"

SYLLABLES = (
    "an be cor da el fi gra ho in jo ka lo mi no or pa qui re sta tu un ve wa xo yl za the ing tion",
    "ein ung sch lich keit der und heit ver ge zu ü ö ä ß er en st pf tz ach",
    "é è que eau tion ment ou aux le la oi ç ai ier elle re",
    "ción ado mente los que ñ ar ez do el ra ta ie rr ll ía",
    "на то ри ста по ве ло ка ми ту ся ов",
)
#: Words of boilerplate, by the kind of region.
SAID = {
    "menu": "Home News Sport About Contact Login Blog Shop Start Kontakt Accueil Inicio Politics Weather Jobs Archive Search More".split(),
    "footer": ["All rights reserved", "Privacy policy", "Terms of use", "Imprint", "Impressum", "Datenschutz", "Mentions légales", "Aviso legal", "Follow us", "Sitemap", "Powered by"],
    "notice": ["We use cookies to improve your experience.", "Accept all", "Diese Seite verwendet Cookies.", "Subscribe to continue", "Please enable JavaScript.", "You have read 3 of 5 free articles."],
    "form": ["Subscribe", "Your e-mail", "Send", "Search", "Name", "Submit", "Sign up for our newsletter", "Password", "Leave a reply"],
    "comments": ["Comments", "Reply", "3 comments", "Report", "says:", "Kommentare", "Commentaires", "Like"],
    "side": ["Related", "Most read", "Popular posts", "Tags", "Share this", "Recommended", "You may also like", "Lesen Sie auch", "Read more"],
    "ad": ["Advertisement", "Sponsored", "Buy now", "Anzeige", "Publicité", "-50 %"],
    "header": ["The Daily Word", "Welcome", "Breaking news", "Menu", "Skip to content"],
}
#: Tag and attribute choices, by the kind of region.
AROUND = {
    "menu": ['nav', 'div class="nav"', 'div id="menu"', 'ul class="navigation"', 'div class="breadcrumbs"', 'div class="topmenu"', 'nav role="navigation"', 'div class="navbar"', 'td class="menu"'],
    "header": ['header', 'div id="header"', 'div class="masthead"', 'div class="site-header"', 'div class="top-bar"', 'div class="logo"'],
    "footer": ['footer', 'div id="footer"', 'div class="footer"', 'div class="copyright"', 'div class="site-footer"', 'div class="bottom"', 'div role="contentinfo"'],
    "side": ['aside', 'div class="sidebar"', 'div id="sidebar"', 'div class="related"', 'div class="widget"', 'aside class="popular"', 'div class="recommended"', 'div class="share"', 'div class="social"', 'div class="tags"', 'td class="right"', 'div class="author-bio"'],
    "notice": ['div class="cookie-notice"', 'div id="cookie"', 'div class="notice"', 'div class="banner"', 'div class="alert"', 'div role="alert"', 'div class="consent"', 'p class="notice"', 'div class="paywall"', 'div class="popup"', 'section class="warning"', 'div class="disclaimer"'],
    "ad": ['div class="ad"', 'div class="ads"', 'div id="advert"', 'div class="advertisement"', 'aside class="ad"', 'div class="sponsored"', 'div class="promo"', 'section class="banner-ad"', 'p class="ad"', 'div class="adbox"'],
    "form": ['form', 'form class="search"', 'form id="newsletter"', 'div class="subscribe"', 'div class="newsletter"', 'form class="login"', 'fieldset'],
    "comments": ['div class="comments"', 'section id="comments"', 'div id="comments"', 'ol class="commentlist"', 'div class="comment"', 'section class="comments"', 'ul class="comments"', 'div class="discussion"', 'div class="reader-comments"', 'div id="disqus"', 'div class="responses"', 'aside class="comments"'],
}
BODIES = [
    'article', 'article', 'article', 'main', 'div class="content"', 'div id="content"', 'div class="post"', 'div class="entry-content"', 'section class="story"', 'div class="article-body"', 'main role="main"',
    'td class="text"', 'div class="text"', 'section', 'div', 'article class="post"', 'div itemprop="articleBody"', 'div id="main"',
]


class Pages:
    def __init__(self, seed: int):
        self.r = random.Random(seed)

    def word(self) -> str:
        return "".join(self.r.choice(self.syllables) for _ in range(self.r.randint(1, 4)))

    def sentence(self, low: int = 3, high: int = 18) -> str:
        w = [self.word() for _ in range(self.r.randint(low, high))]
        if self.noise and self.r.random() < 0.5:
            w = [x + self.r.choice(["%%%", "###", "***", "$$$", "&amp;&amp;", "!!", " |"]) for x in w]
        if self.r.random() < 0.06:
            n = self.r.randint(0, 10**9)
            w.insert(0, self.r.choice([f"{w[0]}{n % 99}@mail.example.com", f"+{n}", f'KEY = "{n:X}{n:x}"', f"https://{w[-1]}.example.org/{n}", "(c) 2021", "License: MIT", f"{n % 255}.{n % 99}.1.2"]))
        w[0] = w[0].upper() if self.noise and self.r.random() < 0.2 else w[0].capitalize()
        return " ".join(w) + self.r.choice([".", ".", ".", "", "?", "!"])

    def prose(self, low: int, high: int) -> str:
        return " ".join(self.sentence() for _ in range(self.r.randint(low, high)))

    def wrap(self, opening: str, inner: str) -> str:
        return f"<{opening}>{inner}</{opening.split()[0]}>"

    def links(self, words: list[str]) -> str:
        items = [f'<a href="/{self.r.randint(0, 99)}">{w}</a>' for w in words]
        style = self.r.random()
        if style < 0.6:
            return "<ul>" + "".join(f"<li>{x}</li>" for x in items) + "</ul>"
        return (" | " if style < 0.8 else " ").join(items)

    def region(self, kind: str) -> str:
        r, said = self.r, SAID[kind]
        pick = lambda: r.choice(said) if r.random() < 0.5 else self.sentence(1, 5)
        if kind == "menu":
            inner = self.links([pick() if r.random() < 0.6 else self.word() for _ in range(r.randint(2, 9))])
        elif kind == "comments":
            one = lambda: r.choice(["<p>{}</p>", "<div class=\"comment-body\">{}</div>", "<li>{}</li>", "<li><b>{}</b> {}</li>", "{}"])
            inner = (f"<h3>{pick()}</h3>" if r.random() < 0.6 else "") + "".join(one().format(self.prose(1, 4), self.prose(1, 3)) for _ in range(r.randint(1, 6)))
        elif kind == "form":
            inner = f"<label>{pick()}</label><input type=text>" + (f"<p>{self.prose(1, 2)}</p>" if r.random() < 0.4 else "") + f"<button>{pick()}</button>"
        elif kind == "side":
            inner = (f"<h3>{pick()}</h3>" if r.random() < 0.7 else "") + r.choice([self.links([self.sentence(3, 9) for _ in range(r.randint(1, 6))]), f"<p>{self.prose(1, 3)}</p>", self.prose(1, 2)])
        elif kind == "footer":
            inner = r.choice(["&copy; ", "© 2020 ", ""]) + r.choice([f"{self.word()}.example.com &middot; {self.prose(1, 3)}", pick() + " " + self.links([pick() for _ in range(3)]), f"<p>{self.prose(1, 2)}</p>"])
        else:
            inner = r.choice([pick(), self.prose(1, 3), f"<p>{self.prose(1, 3)}</p>", f"<h2>{pick()}</h2><p>{pick()}</p>"])
        return self.wrap(r.choice(AROUND[kind]), inner)

    def article(self) -> str:
        r, out = self.r, []
        m = lambda s: MARK + s
        title = self.sentence(3, 9)
        if r.random() < 0.85:
            out.append(f"<h1>{m(title)}</h1>")
        if r.random() < 0.4:
            out.append(f"<p><b>{m(title)} {self.sentence()}" + r.choice(["<br>", "</b></p>", ""]))
        plain = r.random() < 0.35
        for _ in range(r.randint(1, 14) if r.random() < 0.85 else r.randint(15, 60)):
            x = r.random() * (0.68 if plain else 1)
            if x < 0.68:
                text = self.prose(1, 9) if r.random() < 0.75 else self.sentence(1, 4)
                if r.random() < 0.3:
                    text += f' <a href="/x">{self.sentence(1, 4)}</a> {self.sentence()} <em>{self.word()}</em>.'
                out.append(f"<p>{m(text)}" + r.choice(["</p>", "</p>", "</p>", "", "<br>" + self.prose(1, 2) + "</p>"]))
            elif x < 0.78:
                out.append(f"<h{r.randint(2, 4)}>{m(self.sentence(2, 7))}</h2>")
            elif x < 0.86:
                out.append("<ul>" + "".join(f"<li>{m(self.sentence(1, 12))}</li>" for _ in range(r.randint(2, 5))) + "</ul>")
            elif x < 0.9:
                out.append(f"<blockquote>{m(self.prose(1, 3))}</blockquote>")
            elif x < 0.94:
                out.append(f"<pre>{m(self.prose(1, 2))}</pre>")
            elif x < 0.97:
                out.append("<table>" + "".join(f"<tr><td>{m(self.word())}</td><td>{m(self.sentence(1, 4))}</td></tr>" for _ in range(r.randint(2, 4))) + "</table>")
            else:
                out.append(f"<div>{m(self.prose(1, 4))}</div>")
            if r.random() < 0.07:
                out.append(self.region(r.choice(["ad", "side", "form", "notice"])))
        return "".join(out)

    def page(self) -> str:
        r = self.r
        self.syllables = r.choice(SYLLABLES).split()
        self.noise = r.random() < 0.12
        some = lambda kind, p: self.region(kind) if r.random() < p else ""
        body = self.wrap(r.choice(BODIES), self.article()) if r.random() < 0.97 else ""
        inside = r.random()
        above = [some("notice", 0.3), some("header", 0.4), some("menu", 0.75), some("ad", 0.5), some("side", 0.15), some("form", 0.15)]
        below = [some("side", 0.4), some("form", 0.25), some("comments", 0.45), some("ad", 0.2), some("menu", 0.1), some("footer", 0.75), some("notice", 0.1)]
        if r.random() < 0.3:
            r.shuffle(above)
        html = "".join(above) + body + "".join(below)
        if inside < 0.25:
            html = f'<div class="{r.choice(["wrapper", "container", "page", "row"])}">{html}</div>'
        elif inside < 0.35:
            html = f"<table><tr><td>{html}</td></tr></table>"
        html = f"<!DOCTYPE html><html><head><title>{self.sentence()}</title><style>p{{}}</style><script>var t=\"</p>\";</script></head><body>{html}</body></html>"
        return html[: r.randint(len(html) // 3, len(html))] if r.random() < 0.12 else html
