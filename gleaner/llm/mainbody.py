"""Main text of HTML pages by a maximum-scoring subsequence of tokens.

A page is a sequence of words and tags. Words of a unit (text between two block-level tags) score by what a logistic regression over
labelled pages says of it: its length, share of link words, sentence marks, kind of block, and whether the innermost telling element
around it is a place of content or of boilerplate. Words of likely main text score up to 1, others below zero, less than main text
scores so that an advert inside an article doesn't cut it in two; a tag costs the more, the more of its kind labelled pages have outside main
text. One linear scan finds the contiguous run of the greatest sum. Where most of the run's words lie in one element of content (article,
main, or so named), that element is the region, else the run is; units of the region that score above zero are the text, in page order.

Weights come from `labelled_pages`, pages from templates of our own with the main text marked by comments, many without any telling element.
Which names of classes, ids and roles tell is not learned but stated (AWAY, CORE): conventions of common page themes in the languages at hand. A name
after a negation ("no-sidebar") tells nothing, nor does one on html or body, nor one on an element that holds over half of the page's words and its
article or first heading.

Nulls and pages without a positive run give an empty text. Scripts, styles, comments and broken tags at the end are markup. Unclosed
elements end with the element around them or, for paragraphs and list items, with the next block. Long pages are read whole, in time linear in
their length and depth.
"""

from __future__ import annotations

import html as entities
import random
import re
from collections import Counter
from dataclasses import dataclass, field
from functools import lru_cache

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import aside

TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*+)((?:[^>\"']|\"[^\"]*\"|'[^']*')*+)>|<(/?)([a-zA-Z][^\s/>]*+)([^>]*)(?:>|\Z)", re.S)
MARKS = re.compile(r"\b(?:class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>\"']+))", re.I)
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style template noscript iframe svg textarea title select".split())
INLINE = frozenset("a abbr b bdi bdo br cite code data del dfn em font i img ins kbd label mark q s samp small span strong sub sup time tt u var wbr".split())
#: Elements that end an open paragraph.
ENDS_P = frozenset("address article aside blockquote div dl fieldset figure footer form h1 h2 h3 h4 h5 h6 header hr main nav ol p pre section table ul".split())
SAME = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
#: Never text of an article, whatever is learned.
DEAD = frozenset("script style template noscript iframe svg textarea select head form button object canvas".split())
#: Names of classes, ids and roles that tell boilerplate, in English, German, Spanish and French; those that tell content; negations.
AWAY = frozenset("""nav navbar navigation menu breadcrumb breadcrumbs pagination pager topbar masthead header sitenav footer foot bottom copyright legal imprint
  sidebar side aside widget widgets related recommended popular trending newsletter subscribe share sharing social tags tagcloud toolbar
  ad ads adv advert adverts advertisement advertising banner promo promotion sponsor sponsored
  cookie cookies consent notice notices alert popup modal gdpr disclaimer overlay warning
  comment comments commentlist reply replies respond discussion disqus reviews complementary contentinfo
  kopfzeile fusszeile seitenleiste werbung anzeige anzeigen reklame hinweis kommentar kommentare impressum menue
  cabecera pie barra publicidad anuncio anuncios aviso comentario comentarios navegacion
  entete pied publicite annonce annonces avis commentaire commentaires""".split())
CORE = frozenset("article content post entry story main body text maincontent articlebody".split())
NOT = frozenset("no not non without has with is hide hidden ohne sin sans".split())
PLACES = {"nav": -1, "footer": -1, "aside": -1, "menu": -1, "dialog": -1, "article": 1, "main": 1}
HEADS = frozenset("h1 h2 h3 h4 h5 h6".split())
ITEMS = frozenset("li dt dd td th option figcaption".split())
PROSE = frozenset("p blockquote pre".split())
SENTENCE = re.compile(r"[.!?;:…。]")
#: How much less a word outside main text costs than one inside earns.
LENIENT = 0.3


def names_of(attributes: str) -> tuple[tuple[str, ...], ...]:
    """Each class, id and role as its lower-case words."""
    if "=" not in attributes:
        return ()
    return tuple(tuple(re.findall(r"[^\W\d_]+", x)) for m in MARKS.finditer(attributes) for x in (m[1] or m[2] or m[3] or "").lower().split())


def verdict(names: tuple[tuple[str, ...], ...]) -> int:
    """-1 for boilerplate, 1 for content, 0 if the names don't tell."""
    out = 0
    for words in names:
        if not words or words[0] in NOT:
            continue
        own, away = CORE.intersection(words), AWAY.intersection(words)
        # The header of an article is not that of a page.
        if away and not (own and away <= {"header"}):
            return -1
        out = 1 if own and not away else out
    return out


class Node:
    """An element: its tag, what its names say, the element around it, whether it is dead or in a link, and, once the page is read, the words in it
    and its place (-1 boilerplate, 1 content, 0 untold), that of the innermost telling element."""

    __slots__ = ("tag", "said", "up", "dead", "link", "block", "words", "holds", "place", "core")

    def __init__(self, tag: str, said: int, up: Node | None) -> None:
        self.tag, self.said, self.up = tag, said, up
        self.dead = tag in DEAD or bool(up and up.dead)
        self.link = tag == "a" or bool(up and tag in INLINE and up.link)
        self.block = up.block if up and tag in INLINE else tag
        self.words, self.holds, self.place, self.core = 0, tag in ("h1", "main") or (tag == "article" and said >= 0), 0, None


@dataclass
class Token:
    """A run of text, a tag or a comment, with the innermost element open around it."""

    text: str | None
    tag: str
    node: Node
    comment: str = ""


def tokens_of(page: str) -> list[Token]:
    """The page's tokens, places of their nodes settled."""
    root = Node("", 0, None)
    path, where, out, nodes = [root], {}, [], [root]

    def shut(depth: int) -> None:
        while len(path) > depth:
            where[path.pop().tag].pop()

    at, end = 0, len(page)
    while at < end:
        m = TOKEN.search(page, at)
        stop = m.start() if m else end
        if stop > at:
            out.append(Token(page[at:stop], "", path[-1]))
            path[-1].words += len(page[at:stop].split())
        if not m:
            break
        at = m.end()
        name = (m[2] or m[5] or "").lower()
        if not name:
            out.append(Token(None, "", path[-1], m[0]))
            continue
        closing, attributes = m[1] or m[4], m[3] if m[2] else m[6]
        if closing:
            if where.get(name):
                shut(where[name][-1])
            out.append(Token(None, name, path[-1]))
            continue
        if name in ENDS_P and where.get("p"):
            shut(where["p"][-1])
        if name in SAME:
            low = max(1, len(path) - 3)
            i = next((i for i in range(len(path) - 1, low - 1, -1) if path[i].tag in SAME[name]), None)
            if i is not None and not any(x.tag in ("ul", "ol", "table", "dl") for x in path[i:]):
                shut(i)
        out.append(Token(None, name, path[-1]))
        if name in VOID or attributes.rstrip().endswith("/"):
            continue
        if name in RAW:
            close = re.compile(rf"</{re.escape(name)}\s*>", re.I).search(page, at)
            at = close.end() if close else end
            continue
        node = Node(name, verdict(names_of(attributes)) if name not in ("html", "body") else 0, path[-1])
        where.setdefault(name, []).append(len(path))
        path.append(node)
        nodes.append(node)
    for node in reversed(nodes):
        if node.up:
            node.up.words += 0 if node.dead else node.words
            node.up.holds |= node.holds
    for node in nodes[1:]:
        own = PLACES.get(node.tag, 0)
        if node.tag == "header" and node.up.place <= 0:
            own = -1
        if node.said > 0 or (node.said < 0 and not (node.holds and 2 * node.words > root.words)):
            own = node.said
        node.place = own or node.up.place
        node.core = node if own > 0 else None if own < 0 else node.up.core
    return out


@dataclass
class Unit:
    """Texts of one place between two block-level tags: `tokens` are their numbers."""

    node: Node
    tokens: list[int] = field(default_factory=list)
    words: int = 0
    links: int = 0
    sentence: bool = False
    score: float = 0.0

    def features(self) -> list[float]:
        block = self.node.block
        kind = [block in PROSE, block in HEADS, block in ITEMS]
        n = np.log1p(min(self.words, 60))
        return [1.0, n, self.links / self.words, self.node.place < 0, self.node.place > 0, *kind, self.sentence, n * kind[0]]


def units_of(tokens: list[Token]) -> list[Unit]:
    """Units with words, dead ones left out."""
    out: list[Unit] = []
    open_: dict[int, Unit] = {}
    for i, t in enumerate(tokens):
        if t.text is None:
            if t.tag and t.tag not in INLINE:
                open_ = {}
            continue
        n = len(t.text.split())
        if t.node.dead:
            continue
        unit = open_.get(t.node.place)
        if unit is None:
            if not n:
                continue
            unit = open_[t.node.place] = Unit(t.node)
            out.append(unit)
        unit.tokens.append(i)
        unit.words += n
        unit.links += n if t.node.link else 0
        unit.sentence = unit.sentence or bool(SENTENCE.search(t.text))
    return out


def labelled_pages(seed: int = 5, pages: int = 240) -> list[str]:
    """Pages whose main text stands between the comments main and /main. In half of them nothing but the shape of the blocks tells it."""
    r = random.Random(seed)
    stock = ["".join(r.choice("bdfgklmnprst") + r.choice("aeiou") for _ in range(r.randint(1, 4))) for _ in range(400)]
    say = lambda a, b, mark=0.0: " ".join(r.choice(stock) + ("." if r.random() < mark else "") for _ in range(r.randint(a, b)))
    odd = lambda: "".join(r.choice("bcdfgxz") for _ in range(5))
    boxed = lambda inner, names, tag="div": f'<{tag} {r.choice(["class", "id"])}="{r.choice(names)}">{inner}</{tag}>'
    out = []
    for _ in range(pages):
        told = r.random() < 0.5
        names = lambda *told_names: list(told_names) if told else [odd()]  # noqa: B023, E731
        links = lambda n: r.choice(["<ul>{}</ul>", "<div>{}</div>"]).format("".join(f"<li><a href='/x'>{say(1, 4)}</a></li>" if r.random() < 0.7 else f"<a href='/x'>{say(1, 3)}</a> " for _ in range(n)))
        menu = lambda: r.choice([f"<nav>{links(r.randint(3, 12))}</nav>" if told else links(r.randint(3, 14)), boxed(links(r.randint(3, 9)), names("menu", "sidebar"))])  # noqa: B023, E731
        short = lambda: boxed(r.choice(["{}", "{}", "<span>{}</span>"]).format(say(2, 14, 0.1) + r.choice(["", f" <a href='/z'>{say(1, 3)}</a>"])), names("ad", "cookie", "notice", "related"))  # noqa: B023, E731
        blocks = []
        for _ in range(r.randint(2, 9)):
            inner = say(8, 60, 0.1) + "."
            if r.random() < 0.4:
                inner += f" <a href='/y'>{say(1, 3)}</a> {say(1, 9)}"
            if r.random() < 0.3:
                inner += f" <{(t := r.choice(['b', 'em', 'strong', 'i', 'span', 'code']))}>{say(1, 4)}</{t}>"
            shape = r.choice(["<p>{}</p>"] * 9 + ["<blockquote>{}</blockquote>", "<h2>{}</h2>", "<ul><li>{}</li></ul>", "<pre>{}</pre>", "<table><tr><td>{}</td></tr></table>", "<div>{}</div>"])
            blocks.append(shape.format(say(2, 9) if "h2" in shape else inner if r.random() < 0.9 else say(1, 6, 0.2)))
        own = f"<h1>{say(2, 9)}</h1>" + "".join(blocks)
        if told and r.random() < 0.4:
            i = own.find("</p>") + 4
            own = own[:i] + f"<!--/main-->{r.choice([short, menu])()}<!--main-->" + own[i:] if i > 4 else own
        wrap = r.choice(["<article>{}</article>", "<main>{}</main>", '<div class="content">{}</div>']) if told else f'<div class="{odd()}">{{}}</div>'
        talk = boxed("".join(f"<p>{say(5, 30, 0.1)}</p>" for _ in range(r.randint(1, 5))), ["comments"], "section") if told and r.random() < 0.4 else ""
        end = f"<footer>{say(2, 12)}</footer>" if told else r.choice([f"<div>&copy; {say(2, 12)}</div>", f"<p>{say(2, 7)}</p>", links(4)])
        top = f"<header>{say(1, 5)}</header>" if told and r.random() < 0.5 else f"<div>{say(1, 5)}</div>" if r.random() < 0.3 else ""
        out.append(f"<html><head><title>{say(2, 6)}</title></head><body>{top}{menu()}{short() if r.random() < 0.6 else ''}{wrap.format('<!--main-->' + own + '<!--/main-->')}{talk}{menu() if r.random() < 0.3 else ''}{end}</body></html>")
    return out


@dataclass
class Weights:
    """unit: of a unit's features; tags: score of a tag token."""

    unit: np.ndarray
    tags: dict[str, float]
    other_tag: float = -0.15

    def words(self, units: list[Unit]) -> None:
        """Settles each unit's score a word."""
        if units:
            p = 1 / (1 + np.exp(-np.clip(np.array([u.features() for u in units], float) @ self.unit, -30, 30)))
            for u, x in zip(units, 2 * p - 1, strict=True):
                u.score = float(x) if x > 0 else float(x) * LENIENT


def learn(pages: list[str], rounds: int = 400, ridge: float = 1e-3) -> Weights:
    """Logistic regression of units, by Newton steps, and the rate of each tag outside main text."""
    x, y, inside, outside = [], [], Counter(), Counter()
    for page in pages:
        tokens, on, main = tokens_of(page), False, []
        for t in tokens:
            if t.comment in ("<!--main-->", "<!--/main-->"):
                on = t.comment == "<!--main-->"
            main.append(on)
            if t.tag:
                (inside if on else outside)[t.tag] += 1
        for u in units_of(tokens):
            x.append(u.features())
            y.append(main[u.tokens[0]])
    x, y = np.array(x, float), np.array(y, float)
    w = np.zeros(x.shape[1])
    for _ in range(min(rounds, 30)):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        curve = (x * (p * (1 - p) + 1e-6)[:, None]).T @ x / len(y) + ridge * np.eye(len(w))
        w += np.linalg.solve(curve, x.T @ (y - p) / len(y) - ridge * w)
    return Weights(w, {t: -0.02 - 0.28 * (outside[t] + 0.5) / (inside[t] + outside[t] + 1) for t in inside | outside})


@lru_cache(1)
def default_weights() -> Weights:
    return learn(labelled_pages())


def best_run(scores: list[float]) -> tuple[int, int]:
    """(start, end) of the contiguous run of the greatest positive sum, the earliest of equals; (0, 0) if none is positive."""
    best, span, total, start = 0.0, (0, 0), 0.0, 0
    for i, s in enumerate(scores):
        if total <= 0:
            total, start = 0.0, i
        total += s
        if total > best:
            best, span = total, (start, i + 1)
    return span


def main_text(page: str | None, weights: Weights | None = None) -> str:
    weights = weights or default_weights()
    tokens = tokens_of(page or "")
    units = units_of(tokens)
    weights.words(units)
    scores = [weights.tags.get(t.tag, weights.other_tag) if t.tag else 0.0 for t in tokens]
    for u in units:
        for i in u.tokens:
            scores[i] = u.score * len(tokens[i].text.split())
    start, end = best_run(scores)
    run = [u for u in units if u.score > 0 and start <= u.tokens[0] < end]
    cores: Counter = Counter()
    for u in run:
        # Each element of content around the unit has its words; the innermost that has most of them is the region.
        node = u.node.core
        while node is not None:
            cores[node] += u.words
            node = node.up.core if node.up else None
    whole = sum(u.words for u in run)
    region = min((n for n, c in cores.items() if 2 * c > whole), key=lambda n: cores[n], default=None)
    if region is not None:
        run = [u for u in units if u.score > 0 and under(u.node, region)]
    kept = {i for u in run for i in u.tokens}
    if not kept:
        return ""
    blocks, pieces = [], []
    for i in range(min(kept), max(kept) + 1):
        t = tokens[i]
        if t.text is not None:
            if i in kept:
                pieces.append(t.text)
        elif t.tag == "br":
            pieces.append(" ")
        elif t.tag and t.tag not in INLINE:
            blocks.append("".join(pieces))
            pieces = []
    blocks.append("".join(pieces))
    flat = (" ".join(entities.unescape(b).split()) for b in blocks)
    return "\n".join(b for b in flat if b)


def under(node: Node, region: Node) -> bool:
    """Whether region is one of the elements of content around node; a chain of those alone is walked."""
    core = node.core
    while core is not None and core is not region:
        core = core.up.core if core.up else None
    return core is region


def extracted(pages: DataFrame, html: str = "html", column: str = "text") -> DataFrame:
    """pages without the HTML, plus the main text; another column of its name is kept with `_in` after it."""
    weights = default_weights()
    if html != column:
        pages = aside(pages, [column])

    @F.pandas_udf("string")
    def texts(part: pd.Series) -> pd.Series:
        return pd.Series([main_text(x, weights) for x in part], dtype=object)

    return pages.withColumn(column, texts(F.col(html))).select(*[c for c in pages.columns if c not in (html, column)], column)
