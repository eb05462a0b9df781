"""Labelled web pages made up for training: every page draws its own markup habits, words and arrangement.

A page decides for itself how much HTML5 it uses, whether its classes speak, say nothing or are missing, how deep its wrappers go and
whether columns are boxes or table cells. So no single habit tells main text from the rest, and a reader has to weigh
names, structure and words. Class names and phrases below are common on the web; texts are random words.
"""

from __future__ import annotations

import random

_SYLLABLES = "an be co da el fi go ha in ja ko la mi no or pe qu re st tu un vo we xi ya zo ê ß ñ ü ción heit the ing tion der lich ment".split()
_COMMON = "the of and to in is that for it was on are with as at be this have from or had by but not they you which one were all der die und das mit von ist nicht auf für ein eine le la les des et en que est pour dans une el los las por con para se del al".split()

#: Names that sites give to their parts, and phrases found there.
NAMES = {
    "brand": "header masthead banner site-title logo branding top title-bar site-header topbar hd barra kopf".split(),
    "menu": "nav menu navbar main-nav top-menu navigation breadcrumbs site-nav tabs access navigation-bar portal links pager".split(),
    "notice": "cookie-notice cookie-banner cookie-bar consent gdpr notice alert popup modal newsletter subscribe paywall overlay phase-banner".split(),
    "advert": "ad ads advert advertisement sponsored promo banner-ad ad-slot ad-unit adsbox sponsor dfp".split(),
    "side": "sidebar side related widget recommended trending most-read secondary archives moduletable right-column see-also rail more-stories col-4 aside toc".split(),
    "form": "search login signup contact searchform subscribe-form".split(),
    "comments": "comments comment-list disqus reader-comments respond discussion replies responses commentlist feedback".split(),
    "comment": "comment reply comment-body depth response".split(),
    "foot": "footer site-footer bottom copyright colophon foot credits legal site-info bot pie ft powered".split(),
    "share": "share social share-buttons tags social-share pagination meta-links sharing post-nav".split(),
    "main": "content article post entry entry-content story-body main article-body hentry story text body primary node item-page markdown-body section bodycontent page-content blog-post single".split(),
    "wrap": "page wrapper container row col col-8 inner wrap site layout document content-wrap outer grid".split(),
    "title": "title headline entry-title post-title firstheading page-title".split(),
    "byline": "byline meta post-meta author date submitted dateline info posted-on".split(),
    "piece": "paragraph text block p body-text standfirst intro lead note".split(),
}
PHRASES = {
    "brand": ["Home page", "Daily News", "My Blog", "The Journal", "Welcome to our site", "Online Magazine", "Official website", "Startseite", "Accueil"],
    "menu": "Home|About|About us|Contact|News|Blog|Sport|Products|Services|Login|Sign in|Sign up|Help|FAQ|Shop|Archive|Next|Previous|Older|Newer|Index|Links|Guestbook|Terms|Privacy|Start|Kontakt|Über uns|Impressum|Accueil|Actualités|Inicio|Noticias|Contacto|Code|Issues|Search|Video|Science|Culture|Opinion|Feed".split("|"),
    "notice": ["We use cookies to give you the best experience on our site", "This website stores cookies on your computer", "Accept all cookies", "By continuing you agree to our use of cookies", "Subscribe to our newsletter", "Enter your email address", "Sign up for free", "Wir verwenden Cookies", "Nous utilisons des cookies", "Usamos cookies", "Tell us what you think of this page"],
    "button": ["OK", "Accept", "Close", "Subscribe", "Search", "Go", "Send", "Log in", "Submit", "Post comment"],
    "advert": ["Advertisement", "Sponsored", "Buy now and save", "Special offer", "Anzeige", "Publicité", "Order today", "Limited time only"],
    "side": ["Related posts", "Related articles", "Most read", "Recent posts", "Recent comments", "Archives", "Categories", "Popular", "You may also like", "See also", "More stories", "Trending", "Table of contents", "On this page", "Follow us", "About the author", "Mehr zum Thema", "À lire aussi", "Lo más visto"],
    "label": ["Name", "User name", "Password", "Email", "Your name", "Message", "Search", "Country"],
    "comments": ["Comments", "3 comments", "Leave a reply", "Leave a comment", "Responses", "Discussion", "Kommentare", "Commentaires", "Comentarios", "What readers say"],
    "comment": ["says:", "wrote on Monday", "replied", "Submitted by", "Reply", "Great post, thanks for sharing", "I disagree with this", "Thank you, this helped me"],
    "foot": ["Copyright 2012", "© 2019", "All rights reserved", "Powered by", "Proudly powered by", "Theme by", "Terms of use", "Privacy policy", "Last updated in March", "Alle Rechte vorbehalten", "Tous droits réservés", "Todos los derechos reservados", "Published by", "Created using", "Best viewed with any browser", "This page was last edited on 4 May"],
    "share": ["Facebook", "Twitter", "Email", "Print", "Share", "Tweet", "Tags", "Copy link", "Next page", "Previous page"],
    "byline": ["By", "Posted on", "Published", "Written by", "von", "par", "por", "3 May 2015", "12 January 2020", "Monday"],
}


class _Page:
    def __init__(self, rng: random.Random):
        self.rng = rng
        self.out: list[str] = []
        self.labels: list[bool] = []
        self.modern = rng.choice([0.0, 0.3, 0.8, 1.0])
        self.speaking = rng.choice([0.0, 0.0, 0.5, 0.9, 0.9, 1.0])
        self.opaque = rng.choice([0.0, 0.6, 1.0]) if self.speaking < 0.6 else 0.1
        self.plain_words = rng.random()
        self.phrased = rng.choice([0.0, 0.4, 0.8])
        self.habit: dict[str, str] = {}
        self.piece_tag = "p" if rng.random() < 0.85 else "div"
        self.cased = rng.random() < 0.05
        self.junk = rng.choice("#*$%|~^+=•") if rng.random() < 0.05 else ""

    def token(self) -> str:
        r = self.rng
        return "".join(r.choices("abcdefghijklmnopqrstuvwxyz", k=r.randint(1, 4))) + r.choice(["", str(r.randint(0, 99)), "-" + r.choice("abcxyz")])

    def mark(self, part: str, fixed: bool = False) -> str:
        """Attributes of an element that plays a part; a page keeps to what it once chose."""
        r = self.rng
        if part not in self.habit or not fixed and r.random() < 0.2:
            if r.random() < self.speaking:
                value = " ".join(r.sample(NAMES[part], min(len(NAMES[part]), r.choice([1, 1, 1, 2]))))
            else:
                value = self.token() if r.random() < self.opaque else ""
            self.habit[part] = f' {r.choice(["class", "class", "class", "id"])}="{value}"' if value else ""
        return self.habit[part]

    def tag(self, name: str, part: str) -> tuple[str, str]:
        """(element, attributes): the HTML5 element or a box."""
        if self.rng.random() < self.modern:
            return name, self.mark(part) if self.rng.random() < 0.5 else ""
        return self.rng.choice(["div", "div", "div", "section"]), self.mark(part, True)

    def words(self, lo: int, hi: int, stop: bool = True) -> str:
        r = self.rng
        pool = lambda: r.choice(_COMMON) if r.random() < self.plain_words * 0.6 else "".join(r.choices(_SYLLABLES, k=r.randint(1, 4)))
        w = [pool() + (r.choice(",.;!?") if stop and r.random() < 0.12 else "") for _ in range(r.randint(lo, hi))]
        if self.junk and r.random() < 0.7:
            w = [x + self.junk * r.randint(1, 3) for x in w]
        if r.random() < 0.02:
            w = [w[0]] * len(w)
        if r.random() < 0.03:
            w = [y for x in w for y in (x, r.choice("|-/•"))]
        s = " ".join(w)
        s = s.upper() if self.cased or r.random() < 0.02 else s[:1].upper() + s[1:]
        s = s.replace("&", "&amp;")
        return s + ("." if stop and r.random() < 0.9 else "")

    def phrase(self, part: str, lo: int, hi: int, stop: bool = False) -> str:
        r = self.rng
        if r.random() < self.phrased:
            said = r.choice(PHRASES[part]).replace("&", "&amp;")
            return said + (" " + self.words(lo, hi, stop) if hi > 4 and r.random() < 0.6 else "")
        return self.words(lo, hi, stop)

    def put(self, markup: str, *main: bool) -> None:
        self.out.append(markup)
        self.labels.extend(main)

    # parts that aren't main text

    def links(self, part: str, lo: int, hi: int, phrases: str = "menu") -> None:
        r, n = self.rng, self.rng.randint(lo, hi)
        a = lambda: f'<a href="/{r.randint(0, 999)}">{self.phrase(phrases, 1, r.choice([2, 3, 7]))}</a>'
        tag, marks = self.tag("nav" if part == "menu" else "div", part) if part else ("div", "")
        how = r.random()
        if how < 0.6:
            li = r.choice(["ul", "ul", "ol"])
            self.put(f"<{tag}{marks}><{li}>{''.join(f'<li>{a()}</li>' for _ in range(n))}</{li}></{tag}>", *[False] * n)
        elif how < 0.85:
            self.put(f"<{tag}{marks}>{r.choice(['', ' ', ' | ', '<br>']).join(a() for _ in range(n))}</{tag}>", False)
        else:
            self.put(f"<{tag}{marks}>{''.join(f'<div>{a()}</div>' for _ in range(n))}</{tag}>", *[False] * n)

    def menu(self) -> None:
        self.links("menu", 2, 9)

    def brand(self) -> None:
        r = self.rng
        tag, marks = self.tag("header", "brand")
        inner = r.choice(["div", "p", "span", "a", "h1", "font"])
        self.put(f"<{tag}{marks}>")
        self.put(f"<div><{inner}>{self.phrase('brand', 1, 4)}</{inner}></div>", False)
        if r.random() < 0.3:
            self.put(f"<p>{self.words(3, 9)}</p>", False)
        if r.random() < 0.5:
            self.menu()
        self.put(f"</{tag}>")

    def advert(self) -> None:
        r = self.rng
        tag, marks = r.choice(["div", "div", "div", "aside", "section", "p"]), self.mark("advert", True)
        if tag != "p" and r.random() < 0.35:
            n = r.randint(1, 3)
            self.put(f"<{tag}{marks}>{''.join(f'<p>{self.words(3, 25)}</p>' for _ in range(n))}</{tag}>", *[False] * n)
        else:
            self.put(f"<{tag}{marks}>{self.phrase('advert', 2, 30, True)}</{tag}>", False)

    def notice(self) -> None:
        r = self.rng
        n, head = r.randint(1, 2), r.random() < 0.25
        self.put(f"<div{self.mark('notice', True)}>")
        if head:
            self.put(f"<h2>{self.phrase('notice', 1, 5)}</h2>", False)
        self.put("".join(f"<p>{self.phrase('notice', 4, 25, True)}</p>" for _ in range(n)), *[False] * n)
        if r.random() < 0.6:
            self.put(f"<button>{self.phrase('button', 1, 2)}</button>", False)
        self.put("</div>")

    def side(self) -> None:
        r = self.rng
        tag, marks = self.tag("aside", "side")
        self.put(f"<{tag}{marks}>")
        for _ in range(r.randint(1, 3)):
            if r.random() < 0.85:
                h = r.choice(["h2", "h3", "h3", "h4", "div", "p"])
                self.put(f"<{h}>{self.phrase('side', 1, 3)}</{h}>", False)
            if r.random() < 0.65:
                self.links("", 1, 7)
            else:
                self.put(f"<p>{self.phrase('side', 4, 45, True)}</p>", False)
        if r.random() < 0.15:
            self.form()
        self.put(f"</{tag}>")

    def form(self) -> None:
        r = self.rng
        self.put(f"<form{self.mark('form')}>")
        for _ in range(r.randint(1, 3)):
            self.put(f"<p><label>{self.phrase('label', 1, 3)}</label><input name=q></p>", False)
        if r.random() < 0.2:
            self.put(f"<select><option>{self.words(1, 2, False)}</option><option>{self.words(1, 2, False)}</option></select>", False, False)
        self.put(f"<button>{self.phrase('button', 1, 2)}</button></form>", False)

    def comments(self) -> None:
        r = self.rng
        tag = r.choice(["section", "div", "div", "ol", "ul"])
        self.put(f"<{tag}{self.mark('comments', True)}>")
        if tag in ("section", "div"):
            self.put(f"<h3>{self.phrase('comments', 1, 3)}</h3>", False)
        listed = tag in ("section", "div") and r.random() < 0.3
        inner = "li" if listed or tag in ("ol", "ul") else r.choice(["div", "article", "p"] if self.modern else ["div", "p"])
        own = self.mark("comment", True) if r.random() < 0.8 else ""
        if listed:
            self.put("<ul>")
        for _ in range(r.randint(1, 6)):
            if inner == "p" or r.random() < 0.3:
                self.put(f"<{inner}{own}>{self.phrase('comment', 3, 40, True)}</{inner}>", False)
            else:
                who = r.choice(["p", "div", "h4"])
                self.put(f"<{inner}{own}><{who}>{self.phrase('comment', 1, 3)}</{who}><p>{self.phrase('comment', 3, 50, True)}</p></{inner}>", False, False)
        if listed:
            self.put("</ul>")
        if r.random() < 0.25:
            self.form()
        self.put(f"</{tag}>")

    def foot(self) -> None:
        r = self.rng
        tag, marks = self.tag("footer", "foot")
        self.put(f"<{tag}{marks}>")
        if r.random() < 0.3:
            self.links("", 1, 6)
        if r.random() < 0.6:
            inner = r.choice(["", "", "p", "small", "center", "div"])
            self.put(f"<div><{inner}>{self.phrase('foot', 2, 20)}</{inner}></div>" if inner else f"<div>{self.phrase('foot', 2, 20)}</div>" if self.out[-1] != f"<{tag}{marks}>" else self.phrase("foot", 2, 20), False)
        else:
            n = r.randint(1, 3)
            self.put("".join(f"<p>{self.phrase('foot', 2, 15)}</p>" for _ in range(n)), *[False] * n)
        self.put(f"</{tag}>")

    def share(self) -> None:
        self.links("share", 2, 5, "share")

    # main text

    def paragraph(self) -> None:
        r = self.rng
        tag, marks = self.piece_tag, self.mark("piece") if self.piece_tag == "div" or r.random() < 0.1 else ""
        size = r.choice([8, 25, 40, 90, 90, 300])
        how = r.random()
        if how < 0.7:
            self.put(f"<{tag}{marks}>{self.words(1 if size < 90 else 5, size)}</{tag}>", True)
        elif how < 0.82:
            self.put(f'<{tag}{marks}>{self.words(3, 20)} <a href="#">{self.words(1, 4, False)}</a> {self.words(2, 20)}</{tag}>', True)
        elif how < 0.9:  # never closed
            self.put(f"<p>{self.words(3, size)}", True)
        else:
            self.put(f"<p><b>{self.words(1, 30)}<br>", True)

    def piece(self) -> None:
        r = self.rng
        how = r.random()
        if how < 0.68:
            self.paragraph()
        elif how < 0.76:
            k = r.randint(2, 4)
            self.put(f"<h{k}>{self.words(1, 6, False)}</h{k}>", True)
        elif how < 0.84:
            li, n = r.choice(["ul", "ul", "ol"]), r.randint(1, 7)
            top = r.choice([4, 25])
            self.put(f"<{li}>{''.join(f'<li>{self.words(1, top, top > 4)}</li>' for _ in range(n))}</{li}>", *[True] * n)
        elif how < 0.88:
            self.put(f"<blockquote>{self.words(5, 40)}</blockquote>", True)
        elif how < 0.91:
            self.put(f"<pre>{self.words(2, 30)}</pre>", True)
        elif how < 0.94:
            n = r.randint(1, 3)
            self.put(f"<table{r.choice(['', ' border=1'])}>{''.join(f'<tr><td>{self.words(1, 4, False)}</td><td>{self.words(1, 4, False)}</td></tr>' for _ in range(n))}</table>", *[True] * (2 * n))
        elif how < 0.97:
            self.put(f"<figure><img src=x><figcaption>{self.words(3, 14)}</figcaption></figure>", True)
        else:
            self.put(f"<div{self.mark('piece')}><p>{self.words(5, 40)}</p></div>", True)

    def article(self) -> None:
        r = self.rng
        depth = r.choice([0, 0, 1, 1, 2, 3])
        opened = []
        for i in range(depth):
            tag, marks = ("main", "") if r.random() < self.modern * 0.5 and "main" not in opened else ("div", self.mark(r.choice(["wrap", "main"])))
            self.put(f"<{tag}{marks}>")
            opened.append(tag)
        naked = not opened and r.random() < 0.08
        if not naked:
            tag, marks = self.tag(r.choice(["article", "article", "article", "main", "section"]), "main")
            self.put(f"<{tag}{marks}>")
            opened.append(tag)
        h = r.choice(["h1", "h1", "h1", "h2", "h2", "div"])
        marks = self.mark("title") if h == "div" or r.random() < 0.3 else ""
        title = f"<{h}{marks}>{self.words(1, 14, False)}</{h}>"
        lines = [self.phrase("byline", 1, 4)] if r.random() < 0.3 else []
        self.put((f"<header>{title}" if (boxed := r.random() < 0.12) else title), True)
        for x in lines:
            t = r.choice(["p", "div", "div", "time"])
            self.put(f"<{t}{self.mark('byline', True)}>{x}</{t}>" if t != "time" else f"<div><time>{x}</time></div>", True)
        if boxed:
            self.put("</header>")
        body = r.random() < 0.25
        if body:
            self.put(f"<div{self.mark('main')}>")
        listy = r.random() < 0.15
        for _ in range(r.choice([0, 1, 2, 2, 3, 4, 5, 8, 12, 25])):
            if r.random() < (0.06 if not listy else 0.03):
                r.choice([self.advert, self.advert, self.share, self.form, self.side, self.notice])()
            elif listy and r.random() < 0.4:
                n = r.randint(2, 9)
                self.put(f"<ul>{''.join(f'<li>{self.words(2, 20)}</li>' for _ in range(n))}</ul>", *[True] * n)
            else:
                self.piece()
        if body:
            self.put("</div>")
        if r.random() < 0.12:
            self.comments()
        if r.random() < 0.06:
            self.foot()
        stray = r.random() < 0.1
        if not stray:
            self.put("".join(f"</{t}>" for t in reversed(opened)))

    def build(self) -> tuple[str, list[bool]]:
        r = self.rng
        before = [p for p, chance in ((self.notice, 0.2), (self.brand, 0.6), (self.menu, 0.6), (self.form, 0.15), (self.advert, 0.3)) if r.random() < chance]
        left = [self.side] if r.random() < 0.15 else []
        right = [p for p, chance in ((self.share, 0.2), (self.advert, 0.25), (self.comments, 0.3), (self.side, 0.4), (self.form, 0.1)) if r.random() < chance]
        after = [p for p, chance in ((self.menu, 0.15), (self.notice, 0.1), (self.foot, 0.8)) if r.random() < chance]
        if r.random() < 0.25:
            r.shuffle(right)
        self.put(f"<!DOCTYPE html><html><head><title>{self.words(1, 9)}</title></head><body>")
        cells = r.random() < 0.06
        wrap = r.choice(["", "", self.mark("wrap"), self.mark("wrap")]) if not cells else ""
        if wrap:
            self.put(f"<div{wrap}>")
        if cells:
            row = lambda parts: (self.put("<tr><td>"), [p() for p in parts], self.put("</td></tr>"))
            self.put("<table>")
            row(before)
            self.put("<tr><td>")
            for p in left or [self.menu]:
                p()
            self.put("</td><td>")
            self.article()
            self.put("</td></tr>")
            row(right)
            row(after)
            self.put("</table>")
        else:
            for p in before + left:
                p()
            row = r.random() < 0.3
            if row:
                self.put(f"<div{self.mark('wrap')}>")
            self.article()
            for p in right:
                p()
            if row:
                self.put("</div>")
            for p in after:
                p()
        if wrap:
            self.put("</div>")
        return "".join(self.out) + r.choice(["</body></html>", ""]), self.labels


def invented_page(rng: random.Random) -> tuple[str, list[bool]]:
    """A page and, for each of its blocks, whether it is main text."""
    return _Page(rng).build()
