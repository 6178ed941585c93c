"""Main text of a page by its maximum-scoring token run: words score for it, tags against it, weights learnt from labelled pages."""

from __future__ import annotations

import html
import random
import re
from collections import Counter
from functools import lru_cache
from typing import NamedTuple

from pyspark.sql import DataFrame
from pyspark.sql.types import LongType, StringType, StructField, StructType

from .common import map_columns

#: Elements that never hold article text, wherever they stand.
SKIPPED = frozenset("head script style noscript template iframe svg canvas object audio video nav footer aside button select textarea datalist dialog menu".split())
#: Elements whose content is no markup.
RAW = frozenset("script style textarea title noscript iframe template".split())
#: Elements without content.
VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())
#: Elements that stand in a line of text; all others end a block.
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q s samp small span strike strong sub sup time tt u var wbr".split())
#: Elements that stand in a head and don't end it.
IN_HEAD = frozenset("title meta link style script base noscript template".split())
#: Open elements that a new one ends, and those that keep it from looking further out.
IMPLIED = {
    "li": (("li",), ("ul", "ol", "menu")), "dt": (("dt", "dd"), ("dl",)), "dd": (("dt", "dd"), ("dl",)), "tr": (("tr", "td", "th"), ("table",)),
    "td": (("td", "th"), ("tr", "table")), "th": (("td", "th"), ("tr", "table")), "option": (("option",), ("select",)),
}
#: Words in class, id or role that mark an element as no part of the article.
MARKS = frozenset(
    "ad ads advert adverts advertisement advertising sponsor sponsors sponsored promo promos promotion banner sidebar comment comments reply replies respond disqus cookie cookies consent gdpr notice notices "
    "popup modal newsletter subscribe subscription paywall share sharing social related recommended recommendations breadcrumb breadcrumbs pagination pager nav navbar navigation menu "
    "footer masthead header topbar bottombar bottom widget widgets toolbar login signup search disclaimer copyright legal complementary contentinfo dialog alert skip".split()
)
#: Marks of readers' comments, which may have articles of their own inside.
COMMENTS = frozenset("comment comments reply replies respond disqus".split())
#: Words beside a mark that tell of a page's layout, or of a part of the article.
STATES = frozenset("with without no not has have is and enabled disabled open closed free layout content main article entry post story page body hidden left right col column row grid wide narrow".split())
#: Marks that a word before them makes a part of the article.
HEADS = frozenset("header bottom notice".split())
#: Class, id or role of an element that holds the article.
HOLDERS = frozenset(
    "main article articlebody entry-content post-content post-body story-body article-body article-content article-text main-content maincontent page-content story-content "
    "entry hentry post story mw-content-text content blog-post".split()
)
#: Elements that a mark cannot take away, as pages mark their body with a layout's words.
UNMARKED = frozenset("html body article main h1 p".split())
#: Headings before what is no part of the article.
LAST_HEADINGS = re.compile(
    r"(?:\d+ )?(?:reader |user |your )?(?:comments?|responses?|replies|kommentare?|commentaires?|comentarios?)(?: ?\(\d+\))?:?"
    r"|(?:leave|post|write) a (?:comment|reply)|join the (?:discussion|conversation)|(?:related|similar|more|popular|recommended|latest|recent|trending) (?:articles?|posts?|stories|news|reading|links|content|topics)"
    r"|you (?:may|might) (?:also )?(?:like|enjoy)|recommended(?: for you)?|read (?:next|more)|share(?: this)?(?: article| post| story)?|follow us|(?:our )?newsletter|subscribe.{0,40}|sign up.{0,40}",
    re.I,
)
LEGAL = re.compile(r"©|&copy;|&#169;|\(c\) ?\d{4}|\bcopyright\b|\ball rights reserved\b", re.I)
LEGAL_WORDS = 25

_TAG = re.compile(r"""<(?:(/?)([a-zA-Z][^\s/>]*+)((?:[^"'>]++|"[^"]*+"|'[^']*+')*+)>|(/?)([a-zA-Z][^\s/>]*+)([^>]*+)>|[!?][^>]*+>)""")
_MARKED = re.compile(r"""\b(?:class|id|role|itemprop)\s*+=\s*+("[^"]*"|'[^']*'|[^\s"'>]+)""", re.I)
_HIDDEN = re.compile(r"""(?:^|\s)hidden(?=[\s/=]|$)(?!\s*=\s*["']?until-found)|\bstyle\s*+=\s*+["'][^"']*display\s*:\s*none""", re.I)
_PART = re.compile(r"[A-Z]?[a-z]+|[A-Z]+(?![a-z])|[0-9]+")
_HEADING = re.compile(r"h[1-6]")

RESULT = StructType([
    StructField("page_id", LongType()), StructField("url", StringType()), StructField("text", StringType()), StructField("n_chars", LongType()),
])


class Piece(NamedTuple):
    """A tag (no words) or a run of text of a page, the element it stands in, and its place in the page."""

    node: int
    tag: str
    words: int
    text: str
    block: bool
    at: int


class Node:
    """An element: its parent, what its attributes say, its last piece and what it holds."""

    __slots__ = ("name", "up", "marks", "first", "last", "words", "links", "holds")

    def __init__(self, name: str, up: int, marks: int, first: int) -> None:
        self.name, self.up, self.marks, self.first, self.last = name, up, marks, first, 0
        self.words, self.links, self.holds = 0, 0, 0


STRONG, WEAK, COMMENT, HOLDER, HIDDEN = 1, 2, 4, 8, 16
HAS_H1, HAS_ARTICLE, HAS_MAIN, HAS_FIELD = 1, 2, 4, 8


@lru_cache(maxsize=8192)
def marks_of(attributes: str) -> int:
    """What class, id and role say: a whole token (or all its words) is a mark, its first or last word is one, readers' comments, the article's holder."""
    found = HIDDEN if _HIDDEN.search(attributes) else 0
    for value in _MARKED.findall(attributes):
        for token in value.strip("\"'").split():
            if token.lower() in HOLDERS:
                found |= HOLDER
            parts = [p.lower() for p in _PART.findall(token)]
            at = [p for p in parts if p in MARKS]
            if not at:
                continue
            if len(at) == len(parts):
                found |= STRONG
            elif (parts[0] in MARKS or parts[-1] in MARKS) and not (STATES & set(parts) and (at[0] in HEADS or STATES & set(parts[:1] + parts[-1:]) and not COMMENTS & set(parts[-1:]))):
                found |= WEAK
            else:
                continue
            if COMMENTS & set(at):
                found |= COMMENT
    return found


def parse(page: str) -> tuple[list[Piece], list[Node]]:
    """The page as pieces in order, and its elements; an unclosed element ends with its parent or where a new one implies it."""
    out: list[Piece] = []
    nodes = [Node("", -1, 0, 0)]
    stack, names = [0], Counter()
    at, size, tagged = 0, len(page), page.rfind(">")
    lower = None

    def close(depth: int) -> None:
        while len(stack) > depth:
            node = nodes[stack.pop()]
            node.last = len(out)
            names[node.name] -= 1

    def text(upto: int) -> None:
        if upto > at:
            run = page[at:upto]
            out.append(Piece(stack[-1], "", len(run.split()), run, False, at))

    while at < size:
        mark = page.find("<", at)
        if mark < 0 or (mark > tagged and not page.startswith("<!--", mark)):
            text(size)
            break
        if page.startswith("<!--", mark):
            text(mark)
            end = page.find("-->", mark + 4)
            at = size if end < 0 else end + 3
            continue
        m = _TAG.match(page, mark)
        if m is None:
            text(mark + 1)
            at = mark + 1
            continue
        text(mark)
        at = m.end()
        name = (m[2] or m[5] or "").lower()
        if not name:
            continue
        block = name not in INLINE
        if m[1] or m[4]:
            if names[name] > 0:
                depth = len(stack) - 1
                while nodes[stack[depth]].name != name:
                    depth -= 1
                out.append(Piece(stack[depth], "/" + name, 0, "", block, mark))
                close(depth)
            elif block:
                out.append(Piece(stack[-1], "/" + name, 0, "", True, mark))
            continue
        if names["head"] > 0 and name not in IN_HEAD:
            close(next(d for d, k in enumerate(stack) if nodes[k].name == "head"))
        if name in IMPLIED or (block and names["p"] > 0):
            ended, kept = IMPLIED.get(name, ((), ()))
            depth = len(stack) - 1
            while depth > 0 and (own := nodes[stack[depth]].name) not in kept:
                if own in ended or (own == "p" and block):
                    close(depth)
                elif own not in INLINE and own not in ("td", "th", "li", "dd", "dt"):
                    break
                depth -= 1
        rest = m[3] or m[6] or ""
        node = Node(name, stack[-1], marks_of(rest) if rest else 0, len(out))
        nodes.append(node)
        own = len(nodes) - 1
        out.append(Piece(own, name, 0, "", block, mark))
        if name in RAW:
            lower = page.lower() if lower is None else lower
            if len(lower) != size:  # a character whose lower case is longer
                lower = "".join(c.lower() if c < "\x80" else c for c in page)
            end = lower.find("</" + name, at)
            at = size if end < 0 else end
            if end >= 0:
                closing = page.find(">", end)
                at = size if closing < 0 else closing + 1
            node.last = len(out)
            if name == "textarea":
                nodes[node.up].holds |= HAS_FIELD
        elif name in VOID or rest.endswith("/") and not block:
            node.last = len(out)
            if name == "input" and "hidden" not in rest.lower():
                nodes[node.up].holds |= HAS_FIELD
        else:
            stack.append(own)
            names[name] += 1
    close(0)
    return out, nodes


def _off_nodes(pieces: list[Piece], nodes: list[Node], marked: bool) -> list[bool]:
    """Which elements are, or stand in, what is no part of the article; ``marked``: class, id and role count."""
    off = [False] * len(nodes)
    for k, node in enumerate(nodes):
        off[k] = node.name in SKIPPED or bool(node.marks & HIDDEN) or (k > 0 and off[node.up])
    for p in pieces:
        if p.words and not off[p.node]:
            nodes[p.node].words += p.words
    for k in range(len(nodes) - 1, 0, -1):
        node, up = nodes[k], nodes[nodes[k].up]
        up.words += node.words
        own = {"h1": HAS_H1, "article": HAS_ARTICLE, "main": HAS_MAIN, "select": HAS_FIELD, "textarea": HAS_FIELD}.get(node.name, 0)
        up.holds |= node.holds | own
    whole = max(1, nodes[0].words)
    held = [False] * len(nodes)
    for k in range(1, len(nodes)):
        node, most = nodes[k], 2 * nodes[k].words > whole
        held[k] = held[node.up] or node.name in ("article", "main") or bool(node.marks & HOLDER)
        if off[node.up] or off[k]:
            off[k] = True
            continue
        heart = node.holds & (HAS_H1 | HAS_ARTICLE | HAS_MAIN)
        if node.name in ("form", "fieldset"):
            off[k] = bool(node.holds & HAS_FIELD) and not heart and not most
        elif node.name == "header":
            off[k] = not held[node.up] and not most and not node.holds & (HAS_ARTICLE | HAS_MAIN)
        elif marked and node.marks & (STRONG | WEAK) and (node.name not in UNMARKED or node.marks & COMMENT and node.name == "article"):
            if node.marks & COMMENT:
                off[k] = not node.holds & (HAS_MAIN | HAS_H1) and (bool(node.marks & STRONG) or not most or bool(node.holds & HAS_FIELD))
            elif node.marks & STRONG and not node.marks & HOLDER:
                off[k] = not node.holds & (HAS_MAIN | HAS_ARTICLE) and not (most and heart)
            else:
                off[k] = not heart and not most and not node.marks & HOLDER
    # what follows a closing heading, up to one of its rank or the end of its parent
    level, end = 0, -1
    for i, p in enumerate(pieces):
        if i >= end:
            level = 0
        own = nodes[p.node]
        if p.words == 0 and _HEADING.fullmatch(p.tag) and not off[p.node]:
            rank = int(p.tag[1])
            if level and rank <= level:
                level, end = 0, -1
            if not level and rank > 1 and own.words <= 8 and LAST_HEADINGS.fullmatch(" ".join("".join(x.text for x in pieces[i + 1 : own.last] if not x.tag).split())):
                level, end = rank, nodes[own.up].last
        if level and i < end and p.tag and not p.tag.startswith("/"):
            off[p.node] = True
    for k in range(1, len(nodes)):
        off[k] = off[k] or off[nodes[k].up]
    return off


def _holder(nodes: list[Node], off: list[bool]) -> int:
    """The element that holds the article: the article element with most of the main part's words, else the main part, else what a class names; 0 if none."""
    inside = [0] * len(nodes)
    for k in range(len(nodes) - 1, 0, -1):
        inside[nodes[k].up] += inside[k]
    for rank in ("article", "main", ""):
        own = [k for k in range(1, len(nodes)) if not off[k] and (nodes[k].name == rank if rank else nodes[k].marks & HOLDER and nodes[k].name not in ("body", "html"))]
        own = [k for k in own if nodes[k].words]
        if own:
            best = max(own, key=lambda k: (nodes[k].words, -k))
            outer = [k for k in own if k != best and not nodes[best].first <= nodes[k].first < nodes[best].last]
            if 2 * nodes[best].words >= sum(nodes[k].words for k in outer) and 4 * nodes[best].words >= nodes[0].words:
                return best
    return 0


def features(pieces: list[Piece], nodes: list[Node], marked: bool = True) -> list[tuple[str, int, bool]]:
    """(feature, words, emitted) of each piece.

    A feature is the tag, or that it is a run of words, with whether it stands in the article's holder, out of it, or on a page
    without one. Links also tell what they stand in, and elements (~) that they are mostly links. What is off has the feature
    ``off`` and counts for nothing.
    """
    for node in nodes:
        node.words = 0
    off = _off_nodes(pieces, nodes, marked)
    for node in nodes:
        node.words = node.links = 0
    for p in pieces:
        if p.words and not off[p.node]:
            nodes[p.node].words += p.words
    for k in range(len(nodes) - 1, 0, -1):
        node, up = nodes[k], nodes[nodes[k].up]
        up.words += node.words
        up.links += node.words if node.name == "a" else node.links
    holder = _holder(nodes, off)
    first, last = nodes[holder].first, nodes[holder].last
    title = -1
    if holder and not nodes[holder].holds & HAS_H1:
        before = [k for k in range(1, holder) if nodes[k].name == "h1" and not off[k] and nodes[k].words]
        title = before[-1] if before else -1
    out: list[tuple[str, int, bool]] = []
    start = 0
    for i, p in enumerate(pieces):
        node = nodes[p.node]
        if not holder:
            place = "free"
        elif first <= i < last or (title >= 0 and nodes[title].first <= i < nodes[title].last):
            place = "in"
        else:
            place = "out"
        if off[p.node]:
            out.append(("off", 0, False))
        elif not p.tag:
            out.append((f"word:{place}", p.words, True))
        else:
            name = p.tag.lstrip("/")
            if name == node.name and 2 * node.links > node.words:
                name += "~"
            if name == "a":
                outer = node.up if nodes[p.node].name == "a" else p.node
                while outer > 0 and nodes[outer].name in INLINE:
                    outer = nodes[outer].up
                name = "a@" + (own if (own := nodes[outer].name) in ("p", "li", "td", "h1", "h2", "h3") else "div")
            out.append((f"{name}:{place}", 0, False))
        if p.block or i + 1 == len(pieces):
            if place != "in" and 0 < sum(n for _, n, _ in out[start:]) <= LEGAL_WORDS and LEGAL.search(" ".join(x.text for x in pieces[start : i + 1] if not x.tag)):
                out[start:] = [("off", 0, False) if e else (f, n, e) for f, n, e in out[start:]]
            start = i + 1
    return out


def best_run(scores: list[float]) -> tuple[int, int]:
    """Start and end (exclusive) of the contiguous run of the largest sum, the first of equals; (0, 0) if none is positive."""
    best, found, total, start = 0.0, (0, 0), 0.0, 0
    for k, score in enumerate(scores):
        if total <= 0:
            total, start = 0.0, k
        total += score
        if total > best:
            best, found = total, (start, k + 1)
    return found


#: Score of a tag that no labelled page has, by place; inline tags count a fifth.
UNSEEN = {"in": -0.02, "out": -1.0, "free": -0.3}


def scores_of(page: list[tuple[str, int, bool]], weights: dict[str, float]) -> list[float]:
    """Scores of the pieces; equal neighbouring words would score alike, so a run of text is taken as one."""
    out = []
    for f, n, _ in page:
        if f == "off":
            out.append(0.0)
        elif f.startswith("word:"):
            out.append(weights[f] * n)
        elif f in weights:
            out.append(weights[f])
        else:
            name, place = f.split(":")
            out.append(UNSEEN[place] * (0.2 if name.rstrip("~") in INLINE or name.startswith("a@") else 1))
    return out


def labelled_run(page: str, region: str) -> tuple[int, int]:
    """The pieces from the first to the last article word of ``region``, a part of ``page``."""
    pieces, nodes = parse(page)
    start = page.index(region)
    seen = features(pieces, nodes)
    own = [k for k, p in enumerate(pieces) if start <= p.at < start + len(region) and seen[k][2] and seen[k][1]]
    return (own[0], own[-1] + 1) if own else (0, 0)


def fit_weights(labelled: list[tuple[str, str]], rounds: int = 20) -> dict[str, float]:
    """Weights from pages with the markup of their article (a part of the page), by averaged structured perceptron.

    Each round finds the best run under the present weights and moves towards the labelled run by the difference in
    counts. Words stay positive and tags negative. In the holder a word outweighs any tag around it, so no short block is lost.
    """
    data = [(features(*parse(page)), labelled_run(page, region)) for page, region in labelled]
    start = {"in": (1.0, -0.02), "out": (0.05, -0.5), "free": (1.0, -0.3)}
    weights = {f"word:{place}": w for place, (w, _) in start.items()}
    for f in {f for seen, _ in data for f, _, _ in seen if f != "off"}:
        weights.setdefault(f, start[f.split(":")[1]][1])
    total, steps = dict.fromkeys(weights, 0.0), 0
    for _ in range(rounds):
        for seen, (a, b) in data:
            x, y = best_run(scores_of(seen, weights))
            if [k for k in range(x, y) if seen[k][1]] != [k for k in range(a, b) if seen[k][1]]:
                for k in set(range(a, b)) ^ set(range(x, y)):
                    f, n, _ = seen[k]
                    if f != "off":
                        weights[f] += (1 if a <= k < b else -1) * (min(n, 20) * 0.002 if n else 0.05)
            for f, w in weights.items():
                place = f.split(":")[1]
                if f.startswith("word:"):
                    weights[f] = min(max(w, 0.02 if place == "out" else 0.5), 0.3 if place == "out" else 1.5)
                else:
                    weights[f] = min(max(w, -0.2), -0.01) if place == "in" else min(max(w, -4.0), -0.02)
            steps += 1
            for f, w in weights.items():
                total[f] += w
    return {f: round(w / steps, 3) for f, w in total.items()}


def labelled_pages(n: int = 240, seed: int = 11) -> list[tuple[str, str]]:
    """Generated pages of common layouts with the markup of their articles: the labelled pages the weights come from."""
    rng = random.Random(seed)
    words = [a + b for a in ("lo", "mer", "ta", "qui", "ven", "sor") for b in ("na", "rit", "do", "lem", "ka")]
    prose = lambda lo, hi: " ".join(rng.choice(words) for _ in range(rng.randint(lo, hi)))
    link = lambda lo=1, hi=2: f'<a href="/{rng.choice(words)}">{prose(lo, hi)}</a>'
    times = lambda lo, hi, make, glue="": glue.join(make() for _ in range(rng.randint(lo, hi)))
    kinds = [
        lambda: f"<p>{prose(4, 60)}</p>", lambda: f"<p>{prose(4, 60)}</p>", lambda: f"<p>{prose(4, 20)}<br>{prose(4, 20)}<p>{prose(4, 20)}", lambda: f"<h2>{prose(1, 6)}</h2><p>{prose(10, 40)}</p>",
        lambda: f"<blockquote>{prose(4, 30)}</blockquote>", lambda: f"<ul>{times(2, 12, lambda: f'<li>{prose(1, 8)}</li>')}</ul>", lambda: f"<ol>{times(2, 8, lambda: f'<li>{prose(1, 8)}')}</ol>",
        lambda: f"<pre>{prose(3, 40)}</pre>", lambda: f"<table>{times(2, 12, lambda: f'<tr>{times(2, 4, lambda: f'<td>{prose(1, 3)}</td>')}</tr>')}</table>",
        lambda: f"<dl>{times(2, 8, lambda: f'<dt>{prose(1, 2)}</dt><dd>{prose(1, 8)}</dd>')}</dl>", lambda: f'<figure><img src="x"><figcaption>{prose(2, 12)}</figcaption></figure>',
        lambda: f"<p>{prose(2, 20)} {link()} <i>{prose(1, 4)}</i></p>", lambda: f"<p>{times(3, 12, link, ', ')}</p>", lambda: f"<div>{prose(15, 50)}</div>", lambda: f"<hr><p>{prose(8, 30)}</p>",
    ]
    tops = [
        lambda: f"<nav><ul>{times(3, 9, lambda: f'<li>{link()}</li>')}</ul></nav>", lambda: f"<header><h2>{prose(1, 3)}</h2><p>{prose(3, 8)}</p></header>",
        lambda: f'<div class="menu"><ul>{times(3, 9, lambda: f"<li>{link()}</li>")}</ul></div>', lambda: f"<ul>{times(3, 9, lambda: f'<li>{link()}</li>')}</ul>", lambda: f"<div>{times(3, 8, link, ' | ')}</div>",
        lambda: f"<div><div>{prose(1, 3)}</div></div>", lambda: f'<div class="ad">{prose(2, 25)}</div>', lambda: f'<div class="cookie-banner">{prose(5, 25)} <button>ok</button></div>', lambda: "",
    ]
    ends = [
        lambda: f"<footer>&copy; {prose(2, 25)}</footer>", lambda: f'<div class="footer">{prose(2, 25)}</div>', lambda: f"<aside>{prose(3, 30)}</aside>", lambda: f"<div>{times(3, 9, link, ' | ')}</div>",
        lambda: f'<div class="comments"><p>{prose(3, 30)}</p><p>{prose(3, 30)}</p></div>', lambda: f"<form><label>{prose(1, 4)}</label><input></form>", lambda: f"<div><div>{prose(1, 3)}</div></div>",
        lambda: f"<ul>{times(3, 9, lambda: f'<li>{link(1, 5)}</li>')}</ul>", lambda: f"<div><div>copyright {prose(2, 6)}</div></div>", lambda: f'<div class="related-posts">{times(3, 6, lambda: f"<div>{link(3, 8)}</div>")}</div>',
    ]
    holders = ["article", "main", 'div id="content"', 'div class="post-content"', "section", "div", "td", None]
    pages = []
    for k in range(n):
        body = f"<h1>{prose(1, 9)}</h1>" + "".join(rng.choice(kinds)() for _ in range(rng.choice((1, 2, 4, 9))))
        if rng.random() < 0.15:
            body += f'<div class="ad">{prose(3, 12)}</div><p>{prose(8, 30)}</p>'
        body += f"<p>{prose(8, 40)}</p>" if k % 3 else ""
        top, end = ("".join(rng.choice(x)() for _ in range(rng.randint(1, 3))) for x in (tops, ends))
        wrap = holders[k % len(holders)]
        if wrap == "td":
            inner = f"<table><tr><td>{times(2, 6, link, '<br>')}</td><td>{body}</td></tr></table>"
        else:
            inner = f"<{wrap}>{body}</{wrap.split()[0]}>" if wrap else body
        head = f"<html><head><title>{prose(2, 8)}</title><style>p{{}}</style><script>go()</script></head><body>"
        pages.append((f"{head}{top}{inner}{end}</body></html>", body))
    return pages


@lru_cache(maxsize=1)
def default_weights() -> dict[str, float]:
    return fit_weights(labelled_pages())


def extract(page: str | None, weights: dict[str, float]) -> str:
    """The article's blocks, each with single spaces and trimmed, joined by one space; empty for a page without words.

    Where marks leave nothing, the run is taken without them, so that no page loses all to the words of its classes.
    """
    pieces, nodes = parse(page or "")
    for marked in (True, False):
        seen = features(pieces, nodes, marked)
        a, b = best_run(scores_of(seen, weights))
        blocks, run = [], []
        for p, (_, _, emitted) in zip(pieces[a:b], seen[a:b]):
            if emitted:
                run.append(p.text)
            elif p.block and run:
                blocks.append("".join(run))
                run = []
        blocks.append("".join(run))
        text = " ".join(" ".join(t) for x in blocks if (t := html.unescape(x).split()))
        if text:
            return text
    return ""


def extract_pages(pages_table: DataFrame, weights: dict[str, float] | None = None) -> DataFrame:
    """page_id, url, text and n_chars of every row, over the whole html.

    Null or empty html, and pages without article words, give an empty text; repeated rows are repeated; unclosed
    elements end with the page, with their parent, or where HTML implies their end. Extra columns are not read.
    """
    known = dict(weights or default_weights())

    def setup():
        def row(page_id, url, page):
            text = extract(page, known)
            return page_id, url, text, len(text)

        return row

    return map_columns(pages_table, ["page_id", "url", "html"], RESULT, setup)
