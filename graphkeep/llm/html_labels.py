"""Labelled pages: the main text stands between [[ and ]]. Made up for training the extractor.

PAGES are written by hand. layouts() makes many more by a rule: a page is a frame of navigation,
notices, adverts, asides, comments and footers around a content region, each part drawn from ways
in which pages write it, with class names that say what a part is, say nothing, or are missing.
"""

from __future__ import annotations

import random

PAGES = [
    """<html><head><title>Harbour news</title><style>p{margin:0}</style></head><body><header class="site-header"><h1>The Daily Harbour</h1>
    <nav><ul class="menu"><li><a href="/">Home</a></li><li><a href="/sport">Sport</a></li><li><a href="/about">About us</a></li></ul></nav></header>
    <article>[[<h1>Ferry returns after long repair</h1><p>The old ferry came back to the harbour on Monday morning after nine months of repair.</p>
    <p>Crowds lined the quay, and <b>the captain</b> waved from the bridge. It was <a href="/x">the first trip</a> since spring.</p>]]</article>
    <aside class="sidebar"><h3>Most read</h3><ul><li><a href="/1">Ten best beaches</a></li><li><a href="/2">Storm warning</a></li></ul></aside>
    <section id="comments"><h3>Comments</h3><div class="comment"><p>Great to see it back again!</p></div><div class="comment"><p>Too expensive, I say.</p></div></section>
    <footer>&copy; The Daily Harbour. All rights reserved.</footer></body></html>""",
    """<html><head><title>How to bake rye bread</title><script>track()</script></head><body><div id="nav"><a href="/a">Recipes</a> <a href="/b">Tools</a></div>
    <div class="ad">Buy the best oven now with a great discount.</div><div id="content">[[<h2>How to bake rye bread</h2><p>Mix flour and water the evening before and let the
    dough rest in a warm place.</p><h3>Second day</h3><ul><li>Heat the oven well.</li><li>Bake for an hour on the lowest shelf.</li></ul><blockquote>Patience makes the crust.</blockquote>]]
    </div><form action="/join"><label>Join our newsletter today</label><input type="text"><button>Send it</button></form><div class="footer">Contact and imprint</div></body></html>""",
    """<html><body><div class="cookie-notice"><p>We use cookies to make this site better for everyone. Please accept them.</p><a href="#">Accept all</a></div>
    <main>[[<h1>Annual report of the society</h1><p>The society met four times during the year and elected a new chair.</p><table><tr><th>Year</th><td>Members of the society</td></tr>
    <tr><th>Now</th><td>Two hundred and six</td></tr></table><p>Its library has been moved to the upper floor.</p>]]<div class="advert"><p>Advertisement: fly cheaply to the south this winter.</p></div>
    [[<p>Members may visit it on Fridays until further notice by the board.</p>]]</main><div class="related"><a href="/r">Related stories from the archive</a></div><footer><p>Imprint and terms of use</p></footer></body></html>""",
    """<html lang="en"><head><meta charset="utf-8"><title>A short walk.</title></head><body><nav><ul><li><a href="/one">one</a></li><li><a href="/two">two</a></li><li><a href="/three">three</a></li></ul></nav>
    <!-- ad 3 --><div class="ad">Special prices for winter boots this week.</div><article>[[<h1>A short walk.</h1><p><b>A short walk along the river. We left early.<br><p>The path is wet in
    autumn, and the bridge has been closed since the flood in May.</p><p>Take the upper path.</p>]]</article><footer>&copy; walks.example.org &middot; Written on the road.</footer></body></html>""",
    """<html><body><div class="banner promo">Subscribe for half the price</div><div class="post"><div class="post-body">[[<p>I have rebuilt the old radio, and it plays again.</p><pre>voltage 12
    current 2</pre><p>Only the dial is missing, which a friend will cut from brass.</p><figure><figcaption>The radio on my desk</figcaption></figure>]]</div><div class="share"><a href="#">Share</a>
    <a href="#">Tweet</a></div></div><div class="reply"><p>Nice work, how long did it take you?</p><p>Mine never worked so well.</p></div><div id="sidebar"><p>About me: I repair radios.</p></div></body></html>""",
    """<html><body><header><p>Town council of the valley</p></header><section role="main">[[<h1>Water pipes</h1><p>Work on the pipes begins in June. Streets will be closed one at a time.</p><dl><dt>Where</dt>
    <dd>From the mill to the church</dd></dl>]]</section><div class="popup"><p>Sign up for alerts by mail.</p></div><div class="breadcrumb"><a href="/">Start</a> <a href="/w">Water</a></div>
    <footer><ul><li><a href="/i">Imprint</a></li><li><a href="/p">Privacy notice</a></li></ul><p>Opening hours: Monday to Friday.</p></footer></body></html>""",
    """<html lang="de"><head><title>Der Markt</title></head><body><nav><ul><li><a href="/der">der</a></li><li><a href="/die">die</a></li></ul></nav><div class="ad">Neue Schuhe zum halben Preis.</div>
    <article>[[<h1>Der Markt</h1><p>Der Markt findet wieder jeden Samstag statt.</p><p>Auch im Winter.</p>]]</article><footer>&copy; markt.example.com &middot; Alle Rechte.</footer></body></html>""",
    """<html lang="fr"><head><title>Ici.</title></head><body><nav><ul><li><a href="/le">le</a></li><li><a href="/la">la</a></li></ul></nav><div class="ad">Des prix bas pour cet hiver.</div>
    <article>[[<h1>Ici.</h1><p>Ici.</p>]]</article><footer>&copy; ici.example.net &middot; Tous droits.</footer></body></html>""",
    """<html><body><aside><form><p>Search the site with a word</p><input></form></aside><article><header>[[<h1>Night train to the coast</h1>]]</header><p class="share">Share this with friends</p>
    [[<p>The night train leaves at ten and reaches the coast at dawn.</p><p>Its restaurant car was built long ago, and the <em>tables</em> still shine.</p>]]<aside class="notice"><p>This text may contain links for which we are paid.</p></aside>
    [[<p>Bring a blanket, since the heating is old as well.</p>]]</article><div class="comments"><ol><li>I took it last year and slept well.</li><li>So did we, with two children.</li></ol></div></body></html>""",
]


#: Names that pages give to their content's element, and to elements of any use.
CONTENT_NAMES = "content post entry story text body article main-content page-content blog-post news-text detail prose inner".split()
ANY_NAMES = "wrap wrapper container row col box block site page outer grid panel card unit layout section-a x1 css-a1 main-wrap".split()
NAV_NAMES = "nav menu navbar navigation topnav main-menu links tabs breadcrumbs breadcrumb pagination pager toc-nav".split()
SIDE_NAMES = "sidebar side aside widget related most-read recommended more-links tags tag-list rail promo-box teaser-list".split()
NOTICE_NAMES = "cookie cookie-banner notice alert consent gdpr banner popup modal subscribe newsletter paywall signup disclaimer".split()
ADVERT_NAMES = "ad ads advert advertisement sponsored promo sponsor banner-ad adsense".split()
COMMENT_NAMES = "comments comment comment-list replies reply discussion responses feedback reader-comments disqus".split()
FOOTER_NAMES = "footer foot bottom copyright legal site-footer colophon credits".split()
SHARE_NAMES = "share social sharing share-buttons byline meta author-box".split()


class _Writer:
    def __init__(self, seed: int):
        self.r = random.Random(seed)
        self.plain = 0.0  # how often a paragraph is text in a div, or between line breaks

    def words(self, low: int, high: int) -> str:
        return " ".join("".join(self.r.choice(("ba", "ke", "lo", "mi", "tu", "ra")) for _ in range(self.r.randint(1, 3))) for _ in range(self.r.randint(low, high)))

    def sentence(self, low: int = 6, high: int = 24) -> str:
        return self.words(low, high).capitalize() + self.r.choice("...!?")

    def named(self, tag: str, names: list[str], inside: str, always: bool = False) -> str:
        """An element that has one of the names as its class or id, or none."""
        if not always and self.r.random() < 0.2:
            return f"<{tag}>{inside}</{tag}>"
        return f'<{tag} {self.r.choice(("class", "id", "class"))}="{self.r.choice(names)}">{inside}</{tag}>'

    def links(self, low: int = 3, high: int = 9) -> str:
        some = [f'<a href="/{i}">{self.words(1, 3)}</a>' for i in range(self.r.randint(low, high))]
        kind = self.r.random()
        if kind < 0.5:
            return "<ul>" + "".join(f"<li>{a}</li>" for a in some) + "</ul>"
        if kind < 0.7:
            return "".join(f"<div>{a}</div>" for a in some)
        return self.r.choice((" ", " | ", "")).join(some)

    def paragraph(self, short: bool = False) -> str:
        text = " ".join(self.sentence() for _ in range(1 if short else self.r.randint(1, 6)))
        if self.r.random() < 0.25:
            text += f' <a href="/x">{self.words(1, 4)}</a> {self.words(2, 9)}.'
        if self.r.random() < 0.2:
            text = f'{self.words(2, 5)} <{(t := self.r.choice(("b", "em", "strong", "i")))}>{self.words(1, 6)}</{t}> {text}'
        return text

    def block(self) -> str:
        """One block of a main text."""
        if self.r.random() < self.plain:
            return self.r.choice((f"<div>{self.paragraph()}</div>", f"{self.paragraph()}<br><br>"))
        kind = self.r.random()
        if kind < 0.1:
            return f"<p>{self.sentence(1, 5)}</p>"
        if kind < 0.62:
            return f"<p>{self.paragraph(self.r.random() < 0.3)}</p>"
        if kind < 0.7:
            return f"<p>{self.paragraph()}<br>{self.paragraph()}</p>"
        if kind < 0.78:
            return f"<{(t := self.r.choice(('h2', 'h3', 'h4')))}>{self.words(1, 7)}</{t}>"
        if kind < 0.84:
            return "<ul>" + "".join(f"<li>{self.words(2, 14)}</li>" for _ in range(self.r.randint(2, 5))) + "</ul>"
        if kind < 0.88:
            return f"<blockquote>{self.paragraph(True)}</blockquote>"
        if kind < 0.91:
            return f"<pre>{self.words(4, 20)}</pre>"
        if kind < 0.94:
            rows = "".join(f"<tr><td>{self.words(1, 4)}</td><td>{self.words(1, 8)}</td></tr>" for _ in range(self.r.randint(2, 4)))
            return f"<table>{rows}</table>"
        if kind < 0.97:
            return f"<div>{self.paragraph()}</div>"
        return f'<figure><img src="/i"><figcaption>{self.words(3, 9)}</figcaption></figure>'

    def intrusion(self) -> str:
        """Something between the blocks of a main text that isn't part of it."""
        kind = self.r.random()
        if kind < 0.45:
            return self.named("div", ADVERT_NAMES, self.r.choice((self.sentence(3, 9), f"<p>{self.sentence(3, 12)}</p>")), True)
        if kind < 0.6:
            return self.named("div", SHARE_NAMES, self.links(2, 4), True)
        if kind < 0.8:
            return self.named("aside", SIDE_NAMES + NOTICE_NAMES, f"<p>{self.sentence(4, 12)}</p>")
        return self.named("div", NOTICE_NAMES, f"<p>{self.sentence(4, 14)}</p>", True)

    def content(self) -> str:
        title = f"<h1>{self.words(1, 9)}</h1>" if self.r.random() < 0.85 else ""
        self.plain = self.r.choice((0.0, 0.0, 0.0, 0.0, 0.9))
        blocks = [self.block() if self.plain else f"<p>{self.paragraph()}</p>", *[self.block() for _ in range(self.r.randint(0, 7))]]
        self.r.shuffle(blocks)
        out = f"[[{title}"
        for i, b in enumerate(blocks):
            out += b
            if i + 1 < len(blocks) and self.r.random() < 0.12:
                out += f"]]{self.intrusion()}[["
        out += "]]"
        for _ in range(self.r.choice((0, 0, 1, 1, 2, 3))):
            kind = self.r.random()
            if kind < 0.3:
                out = f"<div>{out}</div>"
            elif kind < 0.6:
                out = self.named(self.r.choice(("div", "div", "section")), CONTENT_NAMES, out, True)
            else:
                out = self.named(self.r.choice(("div", "section")), ANY_NAMES, out, True)
        kind = self.r.random()
        if kind < 0.2:
            return f"<article>{out}</article>"
        if kind < 0.35:
            return f"<main>{out}</main>"
        if kind < 0.42:
            return f'<div role="main">{out}</div>'
        if kind < 0.47:
            return f"<table><tr><td>{self.links()}</td><td>{out}</td></tr></table>"
        return out

    def before(self) -> list[str]:
        out = []
        if self.r.random() < 0.4:
            site = f"<{(t := self.r.choice(('h1', 'h2', 'p', 'div', 'span')))}>{self.words(1, 4)}</{t}>"
            out.append(self.r.choice((f"<header>{site}</header>", self.named("div", ["header", "masthead", "topbar", "site-title", "logo"], site, True), f'<a href="/">{self.words(1, 3)}</a>')))
        if self.r.random() < 0.8:
            out.append(self.r.choice((f"<nav>{self.links()}</nav>", f"<nav>{self.links()}</nav>", self.named("div", NAV_NAMES, self.links()), self.named("ul", NAV_NAMES, self.links()))))
        if self.r.random() < 0.3:
            out.append(self.named("div", NOTICE_NAMES, f"<p>{self.sentence(4, 16)}</p>", True))
        if self.r.random() < 0.35:
            out.append(self.named("div", ADVERT_NAMES, self.r.choice((self.sentence(3, 10), f"<p>{self.sentence(3, 12)}</p>")), True))
        if self.r.random() < 0.15:
            out.append(f"<form><label>{self.words(1, 3)}</label><input><p>{self.words(2, 6)}</p></form>")
        return out

    def after(self) -> list[str]:
        out = []
        if self.r.random() < 0.3:
            out.append(self.named("div", SHARE_NAMES, self.links(2, 5), True))
        if self.r.random() < 0.4:
            notes = "".join(self.r.choice((f'<div class="comment"><p>{self.sentence(3, 20)}</p></div>', f"<li><p>{self.sentence(3, 20)}</p></li>", f"<p>{self.sentence(3, 20)}</p>")) for _ in range(self.r.randint(1, 4)))
            out.append(self.named(self.r.choice(("div", "section", "ol")), COMMENT_NAMES, f"<h3>{self.words(1, 2)}</h3>{notes}", True))
        if self.r.random() < 0.4:
            out.append(self.r.choice((f"<aside>{self.links()}</aside>", f"<aside><p>{self.sentence(3, 14)}</p></aside>", self.named("div", SIDE_NAMES, f"<h3>{self.words(1, 3)}</h3>{self.links()}"))))
        if self.r.random() < 0.15:
            out.append(f"<form><label>{self.words(2, 6)}</label><input></form>")
        if self.r.random() < 0.75:
            line = self.r.choice((f"&copy; {self.words(2, 7)}", f"<p>{self.words(2, 9)}</p>", self.links(2, 5), f"&copy; {self.words(1, 3)} &middot; {self.sentence(2, 9)}"))
            out.append(self.r.choice((f"<footer>{line}</footer>", f"<footer>{line}</footer>", self.named("div", FOOTER_NAMES, line, True))))
        return out

    def page(self) -> str:
        inside = "\n".join([*self.before(), self.content(), *self.after()])
        if self.r.random() < 0.4:
            inside = self.named("div", ANY_NAMES, inside)
        return f"<!DOCTYPE html><html><head><title>{self.words(1, 6)}</title><style>p{{margin:0}}</style></head><body>{inside}</body></html>"


def layouts(n: int, seed: int = 1) -> list[str]:
    """n labelled pages by the rule."""
    writer = _Writer(seed)
    return [writer.page() for _ in range(n)]
