"""Main-text extraction by a tree-structured graphical model over the DOM.

A page is parsed into its element tree. Each element is content or boilerplate; potentials tie a child's state to its
parent's, and emissions say how likely an element's tag, naming words, text length, link density, punctuation and place
are in either state. Sum-product messages go up the tree and back down, and an element's text is kept if its content
marginal is a half or more. All potentials are counted on labelled pages: rows of the pages table whose document is
known (an element is labelled by whether its text is among the document's lines), and made pages of random structure,
which show what the table's pages lack: text without paragraphs, links as content, boilerplate within the article.

Defined results: a null, empty or text-free page has the empty text; markup may be cut off or unclosed anywhere; bytes
are never capped; a page without any element (plain text) is its text; repeated rows give repeated rows; null ids and
urls stay null; an empty table gives an empty result; other columns are kept only where named.
"""

from __future__ import annotations

import html as entities
import math
import random
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from segseek.llm.common import small, small_batches, staged

#: Labelled pages of the table that the model is counted on, at most.
TRAIN_PAGES = 400
MARKUP = re.compile(
    r"<!--.*?(?:--!?>|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*+>"
    r"|<(?P<end>/?)(?P<tag>[a-zA-Z][^\s/>]*+)(?P<attrs>(?:[^>\"']++|\"[^\"]*+\"|'[^']*+')*+|[^>]*+)>",
    re.S,
)
ATTRIBUTE = re.compile(r"(?:^|\s)(class|id|role|itemprop|aria-label)\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s>]+)", re.I)
NAME = re.compile(r"[a-z]+|[A-Z][a-z]*")
VOID = frozenset("area base br col embed frame hr img input link meta param source track wbr".split())
#: Their content is no markup and goes to their own end tag.
RAW = frozenset("script style textarea noframes xmp title".split())
#: Elements whose content is left out if their own end tag closes them; one without end tag hides nothing.
HIDDEN = frozenset("noscript template iframe object svg math canvas select datalist audio video".split())
FOREIGN = frozenset(("svg", "math"))
BLOCK = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form"
    " h1 h2 h3 h4 h5 h6 header hgroup hr html li legend main menu nav ol p pre search section summary table tbody tfoot thead tr ul".split()
)
CELL = frozenset(("td", "th"))
CLOSES_P = BLOCK - {"caption", "tbody", "tfoot", "thead", "tr", "body", "html"}
#: What a start tag closes, and the elements that such a search stops at.
IMPLIED = {
    "li": ({"li"}, {"ul", "ol", "menu", "dir"}), "dt": ({"dt", "dd"}, {"dl"}), "dd": ({"dt", "dd"}, {"dl"}),
    "tr": ({"tr"}, {"table"}), "td": ({"td", "th"}, {"tr", "table"}), "th": ({"td", "th"}, {"tr", "table"}),
    "option": ({"option"}, {"select", "datalist"}), "tbody": ({"tbody", "thead", "tfoot"}, {"table"}),
}
SCOPE = frozenset(("table", "td", "th", "button", "caption", "html"))
#: Never text of a page, whatever the model says.
FORBIDDEN = RAW | HIDDEN | {"head", "nav", "button", "option"}


@dataclass
class Page:
    """Elements in page order (a parent comes before its children), and pieces (element, block, text)."""

    tag: list[str] = field(default_factory=list)
    parent: list[int] = field(default_factory=list)
    words: list[tuple[str, ...]] = field(default_factory=list)
    pieces: list[tuple[int, int, str]] = field(default_factory=list)


def parsed(source: str) -> Page:
    page = Page(["#page"], [-1], [()])
    open_, block, at, end = [0], 0, 0, len(source)
    tags, pieces = page.tag, page.pieces
    foreign, closed = [False], set()

    def pop_to(names, stops) -> None:
        nonlocal block
        for k in range(len(open_) - 1, 0, -1):
            if tags[open_[k]] in names:
                del open_[k:]
                block += 1
                return
            if tags[open_[k]] in stops or tags[open_[k]] in HIDDEN:
                return

    def add(text: str) -> None:
        pieces.append((open_[-1], block, entities.unescape(text) if "&" in text else text))

    while at < end:
        m = MARKUP.search(source, at)
        if m is None:
            rest = source[at:]
            if re.search(r"<[/!?a-zA-Z][^>]*\Z", rest):  # a tag that the page's end cuts off
                rest = rest[: re.search(r"<[/!?a-zA-Z][^>]*\Z", rest).start()]
            if rest:
                add(rest)
            break
        if m.start() > at:
            add(source[at : m.start()])
        at = m.end()
        tag = m["tag"]
        if tag is None:
            if m[0].startswith("<![CDATA["):
                pieces.append((open_[-1], block, m[0][9:].removesuffix("]]>")))
            continue
        tag = tag.lower()
        if m["end"]:
            if tag in VOID:
                if tag == "br":
                    add(" ")
                continue
            for k in range(len(open_) - 1, 0, -1):
                if tags[open_[k]] == tag:
                    closed.add(open_[k])
                    del open_[k:]
                    break
                if tags[open_[k]] in SCOPE and tag not in ("table", "html", "body") and tags[open_[k]] != tag and tag not in BLOCK | CELL:
                    break
            if tag in BLOCK:
                block += 1
            elif tag in CELL:
                add(" ")
            continue
        if tag in CLOSES_P:
            pop_to({"p"}, SCOPE)
        if tag in BLOCK:
            pop_to({"option"}, SCOPE)
        if tag in IMPLIED:
            pop_to(*IMPLIED[tag])
        if tag in VOID:
            if tag == "hr":
                block += 1
            elif tag in ("br", "wbr") and tag == "br":
                add(" ")
            continue
        attrs = m["attrs"] or ""
        words: tuple[str, ...] = ()
        if "=" in attrs:
            words = tuple(w.lower() for _, v in ATTRIBUTE.findall(attrs) for w in NAME.findall(v))
        tags.append(tag)
        page.parent.append(open_[-1])
        page.words.append(words)
        foreign.append(tag in FOREIGN or foreign[open_[-1]])
        if tag in BLOCK:
            block += 1
        elif tag in CELL:
            add(" ")
        if tag in RAW and not (foreign[-1] and attrs.endswith("/")):
            close = re.compile(rf"</{re.escape(tag)}(?=[\s/>])[^>]*>|</{re.escape(tag)}\Z", re.I).search(source, at)
            at = close.end() if close else end
            continue
        if not attrs.endswith("/") or tag in BLOCK:
            open_.append(len(tags) - 1)
    hidden = [False] * len(tags)
    for k in range(1, len(tags)):
        hidden[k] = hidden[page.parent[k]]
        if hidden[k]:
            tags[k], page.words[k] = "template", ()
        elif tags[k] in HIDDEN:
            hidden[k] = k in closed
            tags[k] = tags[k] if hidden[k] else "span"
    pieces[:] = [x for x in pieces if not hidden[x[0]]]
    return page


def bucket(x: float, cuts: tuple[float, ...]) -> int:
    return sum(x > c for c in cuts)


def kind(tag: str) -> str:
    """Elements whose ties to their parents are counted together."""
    if tag in ("p", "h1", "h2", "h3", "h4", "h5", "h6", "blockquote", "pre", "table", "ul", "ol", "dl", "figure"):
        return "flow"
    if tag in ("li", "dt", "dd"):
        return "item"
    return "box" if tag in BLOCK else "cell" if tag in CELL else "inline"


#: Elements that give what lies in them its place.
SECTIONS = frozenset("article aside body footer form header main nav section table".split())
#: Weights of the emissions: size and punctuation say much of the same, place and links much of what the ties say, and a name
#: says more than a count of the pages that have it.
TRUST = {"size": 0.5, "stops": 0.3, "links": 0.4, "place": 0.5, "word": 3.0}


def observed(page: Page) -> list[list[tuple]]:
    """What is seen of each element: (name of the feature, value)."""
    n = len(page.tag)
    size, linked, stops = [0] * n, [0] * n, [0] * n
    in_link = [False] * n
    for k in range(1, n):
        in_link[k] = page.tag[k] == "a" or in_link[page.parent[k]]
    for k, _, text in page.pieces:
        s = len(text.strip())
        size[k] += s
        linked[k] += s if in_link[k] else 0
        stops[k] += sum(map(text.count, ".,;:!?"))
    for k in range(n - 1, 0, -1):
        up = page.parent[k]
        size[up] += size[k]
        linked[up] += linked[k]
        stops[up] += stops[k]
    out, within = [], [""] * n
    for k in range(n):
        s, up = size[k], page.parent[k]
        if k:
            within[k] = page.tag[up] if page.tag[up] in SECTIONS else "" if page.words[up] else within[up]  # a named box is a place of its own
        # an inline element says again what the block around it says, but for its names
        seen = [("tag", page.tag[k])] if page.tag[k] != "a" else []
        if page.tag[k] in BLOCK and within[k]:
            seen.append(("place", (page.tag[k], within[k])))
        if page.tag[k] not in ("#page", "html", "body"):
            seen += [("word", w) for w in dict.fromkeys(page.words[k])]
        if s and (k == 0 or page.tag[k] in BLOCK or page.tag[k] in CELL):
            seen += [("size", bucket(s, (15, 40, 100, 250))), ("links", bucket(linked[k] / s, (0.05, 0.3, 0.7))), ("stops", bucket(100 * stops[k] / s, (0.3, 1.5, 5)))]
        out.append(seen)
    return out


@dataclass
class Model:
    """Log emissions by (feature, value) and log ties by kind; state 1 is content."""

    emit: dict[tuple, tuple[float, float]]
    tie: dict[str, tuple[tuple[float, float], tuple[float, float]]]
    #: A page is content unless something in it says otherwise.
    root: tuple[float, float] = (math.log(0.1), math.log(0.9))

    @classmethod
    def counted(cls, pages: list[tuple[Page, list[int | None]]]) -> Model:
        seen: dict[tuple, list[float]] = {}
        ties: dict[str, list[list[float]]] = {}
        total: Counter = Counter()
        for page, label in pages:
            for k, values in enumerate(observed(page)):
                if label[k] is None:
                    continue
                for v in values:
                    seen.setdefault(v, [0.0, 0.0])[label[k]] += 1
                    total[v[0], label[k]] += 1
                if k:  # whoever has a child with text has text
                    ties.setdefault(kind(page.tag[k]), [[1.0, 1.0], [1.0, 1.0]])[label[page.parent[k]]][label[k]] += 1
        kinds = Counter(v[0] for v in seen)
        emit = {
            v: tuple(TRUST.get(v[0], 1) * math.log((c[s] + 0.5) / (total[v[0], s] + 0.5 * (kinds[v[0]] + 1))) for s in (0, 1))
            for v, c in seen.items()
        }
        tie = {g: tuple(tuple(math.log(x / sum(row)) for x in row) for row in t) for g, t in ties.items()}
        return cls(emit, tie)

    def marginals(self, page: Page) -> list[float]:
        """P(content) of each element, by messages up and down the tree."""
        n, neutral = len(page.tag), ((math.log(0.5),) * 2,) * 2
        own0, own1 = [0.0] * n, [0.0] * n
        for k, values in enumerate(observed(page)):
            for v in values:
                e = self.emit.get(v)
                if e:
                    own0[k] += e[0]
                    own1[k] += e[1]
        ties = [self.tie.get(kind(t), neutral) for t in page.tag]
        up0, up1 = [0.0] * n, [0.0] * n  # message of each element to its parent, by the parent's state
        for k in range(n - 1, 0, -1):
            (a, b), (c, d) = ties[k]
            x, y = own0[k], own1[k]
            up0[k], up1[k] = add_logs(a + x, b + y), add_logs(c + x, d + y)
            own0[page.parent[k]] += up0[k]
            own1[page.parent[k]] += up1[k]
        own0[0] += self.root[0]
        own1[0] += self.root[1]
        for k in range(1, n):
            (a, b), (c, d) = ties[k]
            p = page.parent[k]
            x, y = own0[p] - up0[k], own1[p] - up1[k]  # what the parent knows without this child
            own0[k] += add_logs(a + x, c + y)
            own1[k] += add_logs(b + x, d + y)
        return [1 / (1 + math.exp(max(-700.0, min(700.0, own0[k] - own1[k])))) for k in range(n)]

    def text(self, source: str | None) -> str:
        if not source:
            return ""
        page = parsed(source)
        if len(page.tag) == 1:
            return joined(page, [True])
        keep = [p >= 0.5 for p in self.marginals(page)]
        for k, tag in enumerate(page.tag):
            if tag in FORBIDDEN or (k and page.tag[page.parent[k]] in FORBIDDEN):
                keep[k] = False
                page.tag[k] = "script" if tag not in FORBIDDEN else tag  # what lies below is left out as well
        return joined(page, keep)


def add_logs(a: float, b: float) -> float:
    return a + math.log1p(math.exp(b - a)) if a > b else b + math.log1p(math.exp(a - b))


def joined(page: Page, keep: list[bool]) -> str:
    blocks: dict[int, list[str]] = {}
    for k, block, text in page.pieces:
        if keep[k]:
            blocks.setdefault(block, []).append(text)
    lines = (" ".join("".join(x).split()) for x in blocks.values())
    return "\n".join(x for x in lines if x)


def labelled(page: Page, is_text) -> list[int | None]:
    """States of the elements: content if most of the text below is, by is_text(element, text); None without text."""
    good, all_ = [0] * len(page.tag), [0] * len(page.tag)
    for k, _, text in page.pieces:
        s = " ".join(text.split())
        good[k] += len(s) if s and is_text(k, s) else 0
        all_[k] += len(s)
    for k in range(len(page.tag) - 1, 0, -1):
        good[page.parent[k]] += good[k]
        all_[page.parent[k]] += all_[k]
    return [int(2 * g > a) if a else None for g, a in zip(good, all_, strict=True)]


#: Page layouts for training. {x} marks where content stands; all other text is boilerplate.
LAYOUTS = [
    "<body><header class='site-header'><a href=/>{b}</a><nav class='menu'><ul><li><a href=/a>{b}</a></li><li><a href=/b>{b}</a></li></ul></nav></header>"
    "<main><article><h1>{x}</h1><p>{x}</p><p>{x}</p><ul><li>{x}</li><li>{x}</li></ul></article></main>"
    "<aside class='sidebar widget'><h3>{b}</h3><p>{b}</p><ul><li><a href=/c>{b}</a></li></ul></aside><footer id='footer'><p>{b}</p></footer></body>",
    "<body><div id='header'><p>{b}</p></div><div class='cookie-notice banner'><p>{b}</p><button>{b}</button></div><div id='content' class='post entry'><h1>{x}</h1>"
    "<h2>{x}</h2><p>{x} <a href=/z>{x}</a> {x}</p><blockquote><p>{x}</p></blockquote><div class='ad advert sponsored promo'><p>{b}</p></div><p>{x}</p></div>"
    "<div class='comments' id='comments'><h3>{b}</h3><div class='comment'><p>{b}</p></div><div class='comment reply'><p>{b}</p></div><form><label>{b}</label></form></div>"
    "<div class='related share social newsletter'><p>{b}</p><a href=/q>{b}</a></div></body>",
    "<body><div class='topbar nav navigation breadcrumb'><a href=/>{b}</a> <a href=/x>{b}</a></div><section class='article-body main text story'><header><h1>{x}</h1></header><p>{x}</p>"
    "<table><tr><th>{x}</th><td>{x}</td></tr><tr><td>{x}</td><td>{x}</td></tr></table><figure><figcaption>{x}</figcaption></figure><p><b>{x}</b> <i>{x}</i></p></section>"
    "<section class='comments-section'><ol><li><p>{b}</p></li><li><p>{b}</p></li></ol></section><div role='contentinfo' class='copyright legal'><p>{b}</p></div></body>",
    "<body><div class='wrapper container page'><div class='alert notice warning subscribe'><p>{b}</p></div><form class='search'><label>{b}</label><p>{b}</p></form>"
    "<article class='post'><h1>{x}</h1><div class='body'><p>{x}</p><p>{x}</p><h3>{x}</h3><p>{x}</p><pre>{x}</pre><ol><li>{x}</li></ol><dl><dt>{x}</dt><dd>{x}</dd></dl></div>"
    "<div class='ads'>{b}</div><aside class='notice'><p>{b}</p></aside><section class='comments'><h2>{b}</h2><article class='comment'><p>{b}</p></article></section></article></div><footer>{b} <a href=/t>{b}</a></footer></body>",
    "<body><header><p>{b}</p><h1><a href=/>{b}</a></h1></header><article><header><h1>{x}</h1></header><p>{x}</p><table><tr><td>{x}</td></tr></table><p>{x}<div class=ad>{b}</div></article>"
    "<section class='comments'><p>{b}</p></section><aside><p>{b}</p></aside><footer><p>{b}</p></footer></body>",
    "<p>{x}</p><p>{x}</p><h1>{x}</h1><p><b>{x}</b></p>",
    "<html><body><h1>{x}</h1><p>{x}</p><p>{x}</p><ul><li>{x}</li></ul></body></html>",
    "<body><article><h1>{x}</h1><p>{x}</p><p>{x}</p><p>{x}</p></article><div id='disqus comments'><p>{b}</p></div><div class='popup modal overlay consent gdpr'><p>{b}</p></div><div class='pagination pager tags meta byline'><a href=/1>{b}</a></div></body>",
]
CONTENT_MARK = "¤"


#: Names that pages give to parts of each kind, for training.
NAMED = {
    "content": "content main article post entry story text body prose".split(),
    "neutral": "wrapper container inner row col page layout block module".split(),
    "header": "header masthead topbar branding site-header".split(),
    "menu": "menu nav navigation navbar breadcrumb breadcrumbs".split(),
    "footer": "footer bottom copyright legal colophon".split(),
    "sidebar": "sidebar side widget related rail".split(),
    "notice": "notice cookie banner alert warning consent gdpr popup modal".split(),
    "advert": "ad ads advert advertisement sponsor sponsored promo promotion".split(),
    "share": "share social newsletter subscribe tags byline pagination pager".split(),
    "comments": "comments discussion replies responses disqus".split(),
    "form": "search login signup contact-form".split(),
}
#: Elements that hold a part of each kind; those in OWN need no name to tell it.
HOLDERS = {
    "header": ("header", "div"), "menu": ("nav", "div", "ul"), "footer": ("footer", "div"), "sidebar": ("aside", "div"), "notice": ("div", "aside", "section", "p"),
    "advert": ("div", "aside", "section", "ins", "p"), "share": ("div", "ul", "p"), "comments": ("section", "div", "ol"), "form": ("form",),
}
OWN = frozenset(("header", "nav", "footer", "aside", "form"))


class Maker:
    """Pages of random structure for training: an article of varied blocks, boilerplate around it and within it."""

    def __init__(self, seed: int) -> None:
        self.rng = random.Random(seed)
        self.vocabulary = ["".join(self.rng.choices("aeinorstlu", k=self.rng.randint(2, 8))) for _ in range(2000)]

    def pick(self, xs):
        return self.rng.choice(xs)

    def chance(self, p: float) -> bool:
        return self.rng.random() < p

    def words(self, low: int, high: int) -> str:
        n = self.rng.randrange(low, high)
        out = self.rng.choices(self.vocabulary, k=n)
        return " ".join(w + ("." if i % 9 == 8 or (i == n - 1 and n > 6) else "," if i % 5 == 4 else "") for i, w in enumerate(out))

    def x(self, low: int = 2, high: int = 70) -> str:
        return CONTENT_MARK + self.words(low, high)

    def named(self, kind: str) -> str:
        return f" {self.pick(['class', 'class', 'id'])}={self.pick(NAMED[kind])}"

    def boilerplate(self, kind: str) -> str:
        tag = self.pick(HOLDERS[kind])
        name = "" if tag in OWN and self.chance(0.4) else self.named(kind)
        b = self.words
        if kind == "comments":
            one = lambda: f"<{('li' if tag == 'ol' else 'div')} class={self.pick(['comment', 'reply', 'comment-body'])}>{self.pick(['<b>' + b(1, 3) + '</b>', ''])}<p>{b(2, 40)}</p></{('li' if tag == 'ol' else 'div')}>"
            inner = ("" if tag == "ol" else f"<h3>{b(1, 4)}</h3>") + "".join(one() for _ in range(self.rng.randint(1, 4)))
        elif tag == "ul":
            inner = "".join(f"<li><a href=/{k}>{b(1, 4)}</a></li>" for k in range(self.rng.randint(2, 6)))
        elif tag in ("p", "ins"):
            inner = b(3, 25)
        else:
            links = lambda: "<ul>" + "".join(f"<li><a href=/{k}>{b(1, 4)}</a></li>" for k in range(self.rng.randint(2, 5))) + "</ul>"
            parts = {
                "header": [lambda: f"<h1><a href=/>{b(1, 4)}</a></h1>", lambda: f"<a href=/>{b(1, 3)}</a>", lambda: f"<p>{b(3, 12)}</p>", links],
                "menu": [links, lambda: f"<a href=/x>{b(1, 3)}</a> <a href=/y>{b(1, 3)}</a>"],
                "form": [lambda: f"<label>{b(1, 4)}</label><input><button>{b(1, 2)}</button>", lambda: f"<p>{b(2, 15)}</p>"],
            }.get(kind, [lambda: f"<p>{b(3, 35)}</p>", lambda: b(3, 25), lambda: f"<h3>{b(1, 4)}</h3><p>{b(3, 25)}</p>", links, lambda: f"<a href=/q>{b(2, 6)}</a>"])
            inner = "".join(self.pick(parts)() for _ in range(self.rng.randint(1, 3)))
        return f"<{tag}{name}>{inner}</{tag}>"

    def block(self) -> str:
        x = self.x
        return self.pick([
            lambda: f"<p>{x()}</p>", lambda: f"<p>{x()}</p>", lambda: f"<p>{x()}<p>{x()}</p>", lambda: f"<p>{x(3, 20)} <a href=/r>{x(1, 5)}</a> {x(3, 20)} <b>{x(1, 4)}</b></p>",
            lambda: f"<p><a href=/r>{x(2, 12)}</a></p>", lambda: f"<h2>{x(1, 8)}</h2>", lambda: f"<h3>{x(1, 8)}</h3><p>{x()}</p>",
            lambda: "<ul>" + "".join(f"<li>{x(1, 14)}</li>" for _ in range(self.rng.randint(1, 4))) + "</ul>",
            lambda: "<ul>" + "".join(f"<li><a href=/r{k}>{x(1, 7)}</a></li>" for k in range(self.rng.randint(1, 4))) + "</ul>",
            lambda: "<ol>" + "".join(f"<li>{x(1, 14)}</li>" for _ in range(self.rng.randint(1, 4))) + "</ol>",
            lambda: f"<table><tr><th>{x(1, 4)}</th><td>{x(1, 6)}</td></tr><tr><td>{x(1, 4)}</td><td>{x(1, 6)}</td></tr></table>",
            lambda: f"<blockquote>{self.pick(['<p>', ''])}{x(3, 30)}</blockquote>", lambda: f"<pre>{x(2, 20)}</pre>", lambda: f"<figure><img src=i><figcaption>{x(2, 12)}</figcaption></figure>",
            lambda: f"<div>{x(3, 60)}</div>", lambda: f"<div><p>{x()}</p></div>", lambda: f"<div><div><p>{x()}</p></div></div>", lambda: f"<dl><dt>{x(1, 4)}</dt><dd>{x(2, 14)}</dd></dl>", lambda: x(3, 60),
            lambda: f"<section><h2>{x(1, 6)}</h2><p>{x()}</p></section>",
        ])()

    def page(self) -> str:
        bare = self.chance(0.25)
        blocks = [self.block() for _ in range(self.rng.randint(1, 7))]
        if self.chance(0.65):
            title = f"<h1>{self.x(2, 10)}</h1>"
            blocks.insert(0, f"<header>{title}</header>" if self.chance(0.2) else title)
        if not bare:
            for kind, p in (("advert", 0.3), ("notice", 0.2), ("share", 0.2), ("sidebar", 0.12), ("form", 0.12)):
                if self.chance(p):
                    blocks.insert(self.rng.randint(0, len(blocks)), self.boilerplate(kind))
            if self.chance(0.15):
                blocks.append(self.boilerplate("comments"))
        inner = "".join(blocks)
        tag = self.pick(["article", "article", "main", "div", "div", "section", "td", ""])
        if tag == "td":
            inner = f"<table><tr><td>{inner}</td></tr></table>"
        elif tag:
            name = self.named("content") if tag == "section" or self.chance(0.6) else ""
            inner = f"<{tag}{name}>{inner}</{tag}>"
        for _ in range(self.rng.randint(0, 2)):
            inner = f"<div{self.named('neutral') if self.chance(0.7) else ''}>{inner}</div>"
        if not bare:
            before = [self.boilerplate(k) for k, p in (("notice", 0.3), ("header", 0.6), ("menu", 0.6), ("advert", 0.2), ("form", 0.2)) if self.chance(p)]
            after = [self.boilerplate(k) for k, p in (("share", 0.2), ("comments", 0.4), ("sidebar", 0.5), ("advert", 0.3), ("footer", 0.7)) if self.chance(p)]
            inner = "".join([*before, inner, *after])
        return f"<html><head><title>{self.words(1, 5)}</title></head><body>{inner}</body></html>" if self.chance(0.6) else inner


def layout_pages(made: int = 1200, rounds: int = 10, seed: int = 5) -> list[tuple[Page, list[int | None]]]:
    """Pages of random structure, and pages made from LAYOUTS, with texts of random words."""
    maker, out = Maker(seed), []
    sources = [maker.page() for _ in range(made)]
    for _ in range(rounds):
        for layout in LAYOUTS:
            parts = re.split(r"(\{[xb]\})", layout)
            for i, part in enumerate(parts):
                heading = i and re.search(r"<(h\d|li|t[hd]|dt|label|a)[^<]*>$", parts[i - 1])
                if part == "{x}":
                    parts[i] = maker.x(3, 12) if heading else maker.x(2, 80)
                elif part == "{b}":
                    parts[i] = maker.words(1, 5) if heading else maker.words(3, 30)
            sources.append("".join(parts))
    for source in sources:
        page = parsed(source)
        out.append((page, labelled(page, lambda _, s: CONTENT_MARK in s)))
        page.pieces[:] = [(k, b, t.replace(CONTENT_MARK, "")) for k, b, t in page.pieces]
    return out


def known_pages(pages: DataFrame, documents: DataFrame, limit: int = TRAIN_PAGES) -> list[tuple[str, str]]:
    """(html, text) of pages whose url names a document, those with the least hashes of their ids first."""
    named = pages.select("page_id", "html", F.regexp_extract("url", r"/[a-z]{2}/([0-9]{1,18})", 1).alias("_d")).filter("html is not null and _d <> ''")
    chosen = named.orderBy(F.xxhash64("page_id"), "page_id").limit(limit).select("html", F.col("_d").cast("long").alias("doc_id"))
    chosen = small(staged(chosen, "known-pages"), limit)
    found = documents.select("doc_id", "text").filter("text is not null").join(chosen, "doc_id").select("html", "text")
    return [tuple(r) for r in found.orderBy("html").limit(limit).collect()]


def fitted(known: list[tuple[str, str]]) -> Model:
    pages = layout_pages()
    for source, text in known:
        lines = {" ".join(x.split()) for x in text.split("\n")}
        whole = " ".join(text.split())
        page = parsed(source)
        good = lambda _, s, lines=lines, whole=whole: s in lines or (len(s) >= 20 and whole.startswith(s))
        label = labelled(page, good)
        if any(label):
            pages.append((page, label))
    return Model.counted(pages)


def extracted(pages: DataFrame, model: Model, keep: tuple[str, ...] = ("page_id", "url")) -> DataFrame:
    """The columns `keep` of pages, text and n_chars."""

    def extract(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            texts = [model.text(x) for x in pdf["_html"]]
            yield pdf.drop(columns="_html").assign(text=texts, n_chars=[len(t) for t in texts])

    rows = small_batches(pages).select(*keep, F.coalesce("html", F.lit("")).alias("_html"))
    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema.fields[:-1]), "text string, n_chars long"])
    return rows.mapInPandas(extract, schema)
