"""Main text of web pages by a linear-chain conditional random field over DOM leaf blocks.

A page is read once from left to right with a stack of open elements (end tags that HTML leaves out are
supplied); text between block boundaries is a leaf block. Its features are its ancestors' tags, their class and id words,
its own tag, and the text's length, links, ending and cue words. A two-label chain over the page's blocks is
trained by maximum likelihood (forward-backward in numpy, many pages at a time) and decoded by Viterbi.

Training pages are made here by rule from a fixed seed, with a mark on what is article: the given tables have
no labels. The article stands in many kinds of container, with menus, headers, footers, sidebars, notices, adverts, forms and
reader comments around and inside it, under usual names.

Scripts, styles, comments and markup never make blocks. Character references are decoded, white space inside a
block becomes one space, blocks are trimmed and joined by a line feed. Null or blockless html gives an empty text; an empty table
gives an empty result; rows are kept as they are, repeated ids included. Pages
without an element around their text are one or more bare blocks and are kept or not by the same chain.
"""

from __future__ import annotations

import html
import random
import re
from collections import Counter
from collections.abc import Iterable, Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from roadstate.runtime import ship

TOKEN = re.compile(
    r"<!--.*?(?:-->|(?P<open>\Z))"
    r"|<(?P<raw>script|style|noscript|template|textarea|title|svg|iframe|select)\b[^>]*>.*?(?:</(?P=raw)\s*>|(?P<open2>\Z))"
    r"|<(?P<end>/?)(?P<tag>[a-zA-Z][^\s/>]*)(?P<attrs>(?:[^\"'>]|\"[^\"]*\"|'[^']*')*)>"
    r"|<(?P<end2>/?)(?P<tag2>[a-zA-Z][^\s/>]*)(?P<attrs2>[^>]*)>"
    r"|<[!?/][^>]*>",
    re.S | re.I,
)
#: A comment that starts after the last > of the page.
TAIL = re.compile(r"<!--.*\Z", re.S)
ATTR = re.compile(r"(class|id|role|data-gold)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))", re.I)
WORD = re.compile(r"[a-z]+")
# Block elements, elements without content, and what a new element of a kind closes.
BLOCK = frozenset(
    "address article aside blockquote body button caption center dd details dialog dir div dl dt fieldset figcaption figure footer form "
    "h1 h2 h3 h4 h5 h6 head header hgroup hr html label legend li main menu nav ol option p pre section summary table tbody td tfoot th thead tr ul".split()
)
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
CLOSES = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
WALLS = frozenset("ul ol dl table article section div body main aside nav td th blockquote form header footer".split())
CUES = frozenset("advertisement sponsored cookie cookies subscribe newsletter login sign share comments comment reply copyright rights privacy menu search email related read".split())


class Element:
    """An open block element: its tag and those of its features that no element around it has."""

    __slots__ = ("around", "tag", "new", "score")

    def __init__(self, around: Element | None, tag: str, new: tuple[str, ...]):
        self.around, self.tag, self.new, self.score = around, tag, new, None

    def features(self) -> set[str]:
        """Features of the element and all around it."""
        out, at = set(), self
        while at is not None:
            out.update(at.new)
            at = at.around
        return out


@dataclass
class LeafBlock:
    path: Element | None  # the innermost block element
    text: str
    linked: int  # characters inside links
    gold: bool = False


class OpenElements:
    """The stack of open elements, which finds the innermost element of a tag without a walk."""

    def __init__(self) -> None:
        self.stack: list[tuple[str, Element | None, tuple[str, ...], bool]] = []
        self.places: dict[str, list[int]] = {}
        self.blocks: list[int] = []
        self.held: Counter = Counter()  # features of the open block elements
        self.marked = 0

    def last(self, tags: Iterable[str]) -> int:
        """Place of the innermost element of the tags, -1 if there is none."""
        return max((self.places[t][-1] for t in tags if self.places.get(t)), default=-1)

    def path(self) -> Element | None:
        return self.stack[self.blocks[-1]][1] if self.blocks else None

    def push(self, tag: str, features: list[str], marked: bool) -> None:
        at, element, own = len(self.stack), None, ()
        if tag in BLOCK:
            own = tuple(dict.fromkeys(features))
            element = Element(self.path(), tag, tuple(f for f in own if not self.held[f]))
            self.held.update(own)
            self.blocks.append(at)
        self.places.setdefault(tag, []).append(at)
        self.stack.append((tag, element, own, marked))
        self.marked += marked

    def pop(self, to: int) -> None:
        while len(self.stack) > to:
            tag, element, own, marked = self.stack.pop()
            self.places[tag].pop()
            if element is not None:
                self.blocks.pop()
                self.held.subtract(own)
            self.marked -= marked


def leaf_blocks(page: str | None) -> list[LeafBlock]:
    """The page's leaf blocks in order, in time linear in the page."""
    page = page or ""
    held = OpenElements()
    blocks: list[LeafBlock] = []
    parts: list[str] = []
    linked = at = 0

    def flush() -> None:
        nonlocal linked
        if parts:
            raw = "".join(parts)
            text = " ".join((html.unescape(raw) if "&" in raw else raw).split())
            if text:
                blocks.append(LeafBlock(held.path(), text, linked, held.marked > 0))
            parts.clear()
        linked = 0

    # beyond the last > there is no tag to look for, only what runs to the end
    for m in TOKEN.finditer(page, 0, page.rfind(">") + 1):
        if m.start() > at:
            parts.append(page[at : m.start()])
            if held.places.get("a"):
                linked += m.start() - at
        # a comment or raw element without an end takes the rest of the page
        at = m.end() if m["open"] is None and m["open2"] is None else len(page)
        tag = m["tag"] or m["tag2"]
        if tag is None:
            continue
        tag = tag.lower()
        if tag == "br":
            parts.append(" ")
            continue
        block = tag in BLOCK
        if block:
            flush()
        if m["end"] or m["end2"]:
            place = held.last((tag,))
            # an inline element is closed within its block only
            if place >= 0 and (block or not held.blocks or place > held.blocks[-1]):
                held.pop(place)
            continue
        if block:
            # An open paragraph ends where a block starts; list items and cells end where the next one starts.
            for ends in ({"p"}, CLOSES.get(tag, ())):
                place = held.last(ends)
                if place >= 0 and place > held.last(WALLS.difference(ends)):
                    held.pop(place)
        attrs = m["attrs"] or m["attrs2"] or ""
        if tag in VOID or attrs.endswith("/"):
            continue
        features, marked = ["t=" + tag], False
        if "=" in attrs:
            for a in ATTR.finditer(attrs):
                name, value = a[1].lower(), (a[2] or a[3] or a[4] or "").lower()
                if name == "data-gold":
                    marked = True
                else:
                    features += ["c=" + w for w in WORD.findall(value)]
        held.push(tag, features, marked)
    if at < len(page):
        parts.append(TAIL.sub("", page[at:], count=1))
        linked += len(parts[-1]) if held.places.get("a") else 0
    flush()
    return blocks


def text_features(b: LeafBlock) -> list[str]:
    text = b.text
    n = len(text)
    out = ["len=" + str(min(n.bit_length(), 9)), "end=" + ("." if text[-1] in ".!?…:;\"'”»)" else "a")]
    if b.linked * 2 > n:
        out.append("linked")
    if n < 200:
        out += ["cue=" + w for w in CUES.intersection(WORD.findall(text.lower()))]
        if "©" in text:
            out.append("cue=copyright")
    return out


def path_features(path: Element | None) -> list[str]:
    return ["own=bare"] if path is None else ["own=t=" + path.tag, *sorted(path.features())]


@dataclass
class BlockChain:
    """Weights of the label 'article' against 'other' by feature, and the four transition scores."""

    weights: dict[str, float]
    bias: float
    moves: np.ndarray  # (2, 2)

    def around(self, path: Element | None) -> float:
        """Summed weights of an element's features; each element of a page is summed up once and then known."""
        todo = []
        while path is not None and (path.score is None or path.score[0] is not self):
            todo.append(path)
            path = path.around
        total = 0.0 if path is None else path.score[1]
        for e in reversed(todo):
            total += sum(self.weights.get(f, 0.0) for f in e.new)
            e.score = (self, total)
        return total

    def emission(self, b: LeafBlock) -> float:
        w = self.weights
        own = "own=bare" if b.path is None else "own=t=" + b.path.tag
        return self.bias + w.get(own, 0.0) + self.around(b.path) + sum(w.get(f, 0.0) for f in text_features(b))

    def viterbi(self, blocks: list[LeafBlock]) -> list[bool]:
        (oo, oa), (ao, aa) = self.moves.tolist()
        back = []
        o, a = 0.0, 0.0
        for i, b in enumerate(blocks):
            e = self.emission(b)
            if i:
                from_o, from_a = (o + oo >= a + ao), (o + oa >= a + aa)
                back.append((0 if from_o else 1, 0 if from_a else 1))
                o, a = max(o + oo, a + ao), max(o + oa, a + aa) + e
            else:
                a = e
        label = 1 if a > o else 0
        out = [label]
        for step in reversed(back):
            label = step[label]
            out.append(label)
        return [x == 1 for x in reversed(out)] if blocks else []


def fit_chain(pages: list[list[LeafBlock]], rounds: int = 150, rate: float = 0.1, l2: float = 1e-3) -> BlockChain:
    """Maximum likelihood with Adam over all pages at once; marked blocks are article."""
    pages = [p for p in pages if p]
    names: dict[str, int] = {}
    rows = [[[names.setdefault(f, len(names)) for f in (*path_features(b.path), *text_features(b))] for b in p] for p in pages]
    n, longest = len(pages), max(map(len, pages))
    page_of, at, ids = (np.array(x) for x in zip(*((i, t, f) for i, p in enumerate(rows) for t, fs in enumerate(p) for f in fs)))
    real = np.array([[t < len(p) for t in range(longest)] for p in pages])
    gold = np.array([[t < len(p) and p[t].gold for t in range(longest)] for p in pages])
    sizes = real.sum(1)
    w = np.zeros(len(names) + 5)  # features, bias, four moves
    first, second = np.zeros_like(w), np.zeros_like(w)
    pairs = real[:, 1:]
    wanted_moves = np.array([[(pairs & (gold[:, :-1] == x) & (gold[:, 1:] == y)).sum() for y in (0, 1)] for x in (0, 1)], float)
    for step in range(1, rounds + 1):
        moves = w[-4:].reshape(2, 2)
        score = np.full((n, longest), w[-5])
        np.add.at(score, (page_of, at), w[ids])
        e = np.stack([np.zeros_like(score), score], -1)  # (n, T, 2)
        fwd, bwd = np.zeros_like(e), np.zeros_like(e)
        fwd[:, 0] = e[:, 0]
        for t in range(1, longest):
            x = np.logaddexp(fwd[:, t - 1, 0, None] + moves[0], fwd[:, t - 1, 1, None] + moves[1]) + e[:, t]
            fwd[:, t] = np.where(real[:, t, None], x, fwd[:, t - 1])
        for t in range(longest - 2, -1, -1):
            after = e[:, t + 1] + bwd[:, t + 1]
            x = np.logaddexp(moves[:, 0] + after[:, 0, None], moves[:, 1] + after[:, 1, None])
            bwd[:, t] = np.where(real[:, t + 1, None], x, 0)
        last = fwd[np.arange(n), sizes - 1]
        z = np.logaddexp(last[:, 0], last[:, 1])
        marginal = np.exp(fwd[:, :, 1] + bwd[:, :, 1] - z[:, None]) * real
        diff = (marginal - gold) * real
        joint = np.exp(fwd[:, :-1, :, None] + moves + (e + bwd)[:, 1:, None, :] - z[:, None, None, None]) * pairs[:, :, None, None]
        grad = np.zeros_like(w)
        np.add.at(grad, ids, diff[page_of, at])
        grad[-5] = diff.sum()
        grad[-4:] = (joint.sum((0, 1)) - wanted_moves).ravel()
        grad = grad / n + l2 * w
        first, second = 0.9 * first + 0.1 * grad, 0.99 * second + 0.01 * grad**2
        w -= rate * (first / (1 - 0.9**step)) / (np.sqrt(second / (1 - 0.99**step)) + 1e-8)
    return BlockChain({f: float(w[i]) for f, i in names.items()}, float(w[-5]), w[-4:].reshape(2, 2).copy())


# ---- labelled pages, made by rule -------------------------------------------------------------------------

#: Usual containers of an article and usual names of what is not.
ARTICLES = (
    "<article>", "<article class='post'>", "<main>", "<div class='content'>", "<div id='content'>", "<div class='post-content entry'>", "<div class='article-body'>",
    "<section class='story'>", "<div id='main'>", "<main><article>", "<div class='entry-content text'>", "<article><div class='body'>", "<div role='main'>",
)
ASIDES = (
    "<nav>", "<nav class='menu'>", "<div class='nav'>", "<header>", "<div class='header'>", "<div id='header'>", "<footer>", "<div class='footer'>", "<div id='footer'>", "<aside>",
    "<aside class='sidebar'>", "<div class='sidebar'>", "<div id='sidebar'>", "<div class='cookie-notice'>", "<div class='notice'>", "<div class='banner'>", "<div class='alert'>",
    "<div class='ad'>", "<div class='ads'>", "<div class='advert'>", "<div class='advertisement'>", "<div class='promo'>", "<div class='sponsored'>", "<form>", "<form class='newsletter'>",
    "<form class='search'>", "<form class='login'>", "<div class='comments'>", "<section id='comments'>", "<section class='comments'>", "<div class='comment'>", "<div class='related'>", "<div class='share social'>",
    "<div class='breadcrumbs'>", "<ul class='menu'>", "<div class='popup modal'>", "<div class='subscribe'>", "<div class='widget'>", "<div class='consent gdpr'>",
)
#: Those that also stand inside an article.
INSIDE = ("<div class='ad'>", "<div class='advert'>", "<aside>", "<aside class='ad'>", "<div class='share social'>", "<form class='newsletter'>", "<div class='related'>", "<div class='notice'>", "<nav>", "<section class='comments'>", "<div class='comments'>", "<footer>")


def labelled_page(seed: int) -> str:
    """A page whose article carries a data-gold mark."""
    r = random.Random(seed)
    letters = ["the an er ing tion re of st", "der ein sch ung und ich", "le eau tion ou que re", "la os ción ar que mente"][seed % 4].split()

    def words(n: int) -> str:
        return " ".join("".join(r.choice(letters) for _ in range(r.randint(1, 4))) for _ in range(n)).capitalize()

    def close(opened: str) -> str:
        return "".join(f"</{t}>" for t in reversed(re.findall(r"<(\w+)", opened)))

    def aside(opened: str) -> str:
        shape = r.randrange(5)
        if opened.startswith("<form"):
            body = f"<label>{words(2)}</label><input name='q'><button>{r.choice(['Search', 'Subscribe', words(1)])}</button>" + (f"<p>{words(8)}.</p>" if shape < 2 else "")
        elif "comment" in opened:
            body = "".join(f"<div class='comment'><p>{words(r.randint(3, 40))}.</p></div>" if shape < 3 else f"<p>{words(r.randint(3, 40))}.</p>" for _ in range(r.randint(1, 4)))
        elif opened.startswith("<ul") or shape == 0 or "nav" in opened:
            items = "".join(f"<li><a href='/{i}'>{words(r.randint(1, 2))}</a></li>" for i in range(r.randint(2, 7)))
            body = items if opened.startswith("<ul") else f"<ul>{items}</ul>"
        elif shape == 1:
            body = f"<h3>{words(2)}</h3><p>{words(r.randint(4, 25))}.</p>"
        elif shape == 2:
            body = f"<p>{words(r.randint(4, 40))}.</p>"
        elif shape == 3 and "footer" in opened:
            body = f"&copy; {words(2)} &middot; {words(5)}."
        else:
            body = f"{words(r.randint(2, 20))}."
        return opened + body + close(opened)

    def paragraph() -> str:
        text = words(r.choice([1, 3, 10, 30, 80])) + r.choice([".", ".", ".", "", "!"])
        kind = r.randrange(12)
        if kind == 0:
            return f"<h2>{words(r.randint(1, 6))}</h2>"
        if kind == 1:
            return "<ul>" + "".join(f"<li>{words(r.randint(1, 12))}.</li>" for _ in range(3)) + "</ul>"
        if kind == 2:
            return f"<blockquote><p>{text}</p></blockquote>"
        if kind == 3:
            return f"<p><b>{text}<br>"
        if kind == 4:
            return f"<p>{words(3)} <a href='x'>{words(4)}</a> {text}</p>"
        if kind == 5:
            return f"<div>{text}</div>"
        if kind == 6:
            return f"<table><tr><td>{words(2)}</td><td>{text}</td></tr></table>"
        return f"<p>{text}</p>"

    opened = r.choice(ARTICLES)
    marked = opened.replace(">", " data-gold='1'>", 1)
    # What stands inside the article carries no mark of its own: it is cut out by closing and opening the container.
    body = [f"<h1>{words(r.randint(2, 9))}</h1>" if r.random() < 0.8 else f"<header><h1>{words(5)}</h1></header>" if r.random() < 0.5 else ""]
    for _ in range(r.randint(1, 12)):
        body.append(paragraph())
        if r.random() < 0.08:
            body.append(aside(r.choice(INSIDE)).replace(">", " data-other='1'>", 1))
    article = marked + "".join(body) + close(opened)
    above = [aside(r.choice(ASIDES)) for _ in range(r.randint(0, 4))]
    below = [aside(r.choice(ASIDES)) for _ in range(r.randint(0, 4))]
    inner = "".join(above) + article + "".join(below)
    if r.random() < 0.3:
        inner = f"<div class='wrapper container'>{inner}</div>"
    return f"<!DOCTYPE html><html><head><title>{words(4)}</title></head><body>{inner}</body></html>"


def labelled_blocks(seed: int) -> list[LeafBlock]:
    """Blocks of a labelled page: article unless inside an element with data-other."""
    page = labelled_page(seed)
    kept = leaf_blocks(re.sub(r"<(\w+)([^>]*) data-other='1'>", r"<\1\2 role='xother'>", page))
    out = []
    for b in kept:
        names = b.path.features() if b.path else set()
        path = b.path and Element(None, b.path.tag, tuple(sorted(names - {"c=xother"})))
        out.append(LeafBlock(path, b.text, b.linked, b.gold and "c=xother" not in names))
    return out


@lru_cache(maxsize=2)
def default_chain(pages: int = 400) -> BlockChain:
    return fit_chain([labelled_blocks(i) for i in range(pages)])


def main_text(page: str | None, chain: BlockChain) -> str:
    blocks = leaf_blocks(page)
    return "\n".join(b.text for b, keep in zip(blocks, chain.viterbi(blocks)) if keep)


def extract(df: DataFrame, id_col: str = "page_id", html_col: str = "html", chain: BlockChain | None = None) -> DataFrame:
    """(id_col, url if there is one, text, n_chars): the main text of every row's whole html."""
    ship(df.sparkSession)
    model = default_chain() if chain is None else chain

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for i in range(0, len(b), 256):
                part = b.iloc[i : i + 256]
                texts = [main_text(h, model) for h in part[html_col]]
                yield part.drop(columns=html_col).assign(text=texts, n_chars=[len(t) for t in texts])

    kept = [c for c in (id_col, "url") if c in df.columns]
    schema = ", ".join(f"`{c}` {df.schema[c].dataType.simpleString()}" for c in kept)
    return df.select(*kept, html_col).mapInPandas(run, f"{schema}, text string, n_chars long")
