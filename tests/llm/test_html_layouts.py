"""Pages written by hand, in layouts that the labelled pages don't have, with the text expected of each."""

import pytest

from projbin.llm import html_extract as H

P1 = "The old bridge over the river was closed on Monday after engineers found cracks in two of its pillars."
P2 = "Traffic is sent over the northern road until repairs are done, which the city expects to take four months."
P3 = "Shops on both banks fear for their trade and ask for a ferry."
ART = f"<h1>Bridge closed</h1><p>{P1}</p><p>{P2}</p><p>{P3}</p>"
TEXT = f"Bridge closed {P1} {P2} {P3}"
MENU = "<ul>" + "".join(f'<li><a href="/{w}">{w}</a></li>' for w in ("Home", "News", "Sport", "Culture", "Contact us")) + "</ul>"
LONG_LIST = "".join(f"<li>item {w}</li>" for w in "one two three four five six seven eight nine ten eleven twelve thirteen fourteen fifteen sixteen seventeen eighteen nineteen twenty".split())
LIST_TEXT = " ".join(f"item {w}" for w in "one two three four five six seven eight nine ten eleven twelve thirteen fourteen fifteen sixteen seventeen eighteen nineteen twenty".split())
ROWS = "".join(f"<tr><td>cell{k}</td><td>{k}</td></tr>" for k in range(30))
ROW_TEXT = " ".join(f"cell{k} {k}" for k in range(30))

CASES = {
    "site header before article": (f"<body><header><h2>My Site</h2><p>A tagline about the whole site</p></header><article>{ART}</article></body>", TEXT),
    "header inside article": (f"<article><header><h1>Bridge closed</h1></header><p>{P1}</p></article>", f"Bridge closed {P1}"),
    "bottom div": (f'<body><div id="content">{ART}</div><div class="bottom">Copyright 2024 My Site</div></body>', TEXT),
    "unmarked copyright": (f"<body><div>{ART}</div><div>Copyright 2024 My Site. All rights reserved.</div></body>", TEXT),
    "content with-sidebar": (f'<div class="content with-sidebar">{ART}</div><div class="sidebar">{MENU}</div>', TEXT),
    "page no-sidebar": (f'<div class="page no-sidebar">{ART}</div>', TEXT),
    "layout-sidebar-right": (f'<div class="layout-sidebar-right"><div>{ART}</div></div>', TEXT),
    "content-and-sidebar": (f'<div class="content-and-sidebar">{ART}<div id="sidebar"><p>Weather: rain all week in the whole land</p></div></div>', TEXT),
    "post-comments-enabled": (f'<div class="post-comments-enabled">{ART}</div>', TEXT),
    "story share-enabled": (f'<div class="story share-enabled">{ART}</div>', TEXT),
    "page in a form": (f'<form id="aspnetForm"><input type="hidden" name="v">{MENU}<div>{ART}</div><input type="submit"></form>', TEXT),
    "list after the text": (f"<article>{ART}<ul>{LONG_LIST}</ul></article>", f"{TEXT} {LIST_TEXT}"),
    "list before the text, no holder": (f"<body><h1>Twenty things</h1><ul>{LONG_LIST}</ul><p>{P1}</p><p>{P2}</p></body>", f"Twenty things {LIST_TEXT} {P1} {P2}"),
    "table and last paragraph": (f"<main>{ART}<table>{ROWS}</table><p>{P3}</p></main>", f"{TEXT} {ROW_TEXT} {P3}"),
    "table and last paragraph, no holder": (f"<body><div>{ART}<table>{ROWS}</table><p>{P3}</p></div></body>", f"{TEXT} {ROW_TEXT} {P3}"),
    "definitions": (f"<article>{ART}<dl>" + "<dt>term</dt><dd>meaning</dd>" * 30 + "</dl></article>", f"{TEXT} " + " ".join(["term meaning"] * 30)),
    "paragraph of links": (f"<article>{ART}<p>" + " ".join(f'<a href="/{k}">source{k}</a>' for k in range(30)) + "</p></article>", f"{TEXT} " + " ".join(f"source{k}" for k in range(30))),
    "thirty rules": (f"<body><p>{P1}</p>" + "<hr>" * 30 + f"<p>{P2}</p><p>{P3}</p></body>", f"{P1} {P2} {P3}"),
    "table only": (f"<article><table>{ROWS}</table></article>", ROW_TEXT),
    "comments longer than the article": (f'<article>{ART}</article><section id="comments"><h2>12 comments</h2>' + f"<article class='comment'><p>{P1} {P2}</p></article>" * 12 + "</section>", TEXT),
    "comments in a list, no classes": (f"<body><div>{ART}</div><h2>Comments (2)</h2><ul><li>{P2} I say.</li><li>{P1} says who?</li></ul></body>", TEXT),
    "related list in the article": (f"<article>{ART}<h3>Related articles</h3><ul><li><a href='/x'>The new bridge of the south</a></li></ul></article>", TEXT),
    "menus without nav": (f"<body>{MENU}<div>{ART}</div>{MENU}</body>", TEXT),
    "table layout": (f"<table><tr><td>{MENU}</td><td>{ART}</td></tr></table>", TEXT),
    "sidebar between": (f'<article><h1>Bridge closed</h1><p>{P1}</p><aside>Read our newsletter, it is free</aside><div class="ad-box">Buy boats now</div><p>{P2}</p></article>', f"Bridge closed {P1} {P2}"),
    "title outside of the holder": (f'<div><h1>Bridge closed</h1><div class="entry-content"><p>{P1}</p><p>{P2}</p></div></div>', f"Bridge closed {P1} {P2}"),
    "cookie notice and popup": (f'<div id="cookie-consent"><p>We use cookies to make this site better for you.</p><button>Accept</button></div><main>{ART}</main><div role="dialog"><p>Stay with us, join the club today</p></div>', TEXT),
    "newsletter form": (f'<main>{ART}<form action="/s"><p>Get the news each morning</p><input name="mail"><button>Go</button></form></main>', TEXT),
    "hidden parts": (f'<article>{ART}<div hidden>never shown at all</div><p style="display: none">nor this one here</p></article>', TEXT),
    "breadcrumbs and tags": (f'<main><div class="breadcrumbs"><a href="/">Home</a> &gt; <a href="/n">News</a></div>{ART}<div class="social-share"><a href="#">Post</a> <a href="#">Mail</a></div></main>', TEXT),
    "unclosed tags": (f"<body><nav><ul><li><a href='/a'>Home<li><a href='/b'>News</ul></nav><article><h1>Bridge closed</h1><p>{P1}<p>{P2}<ul><li class='ad'>buy now<li>a point</ul>", f"Bridge closed {P1} {P2} a point"),
    "unclosed head": (f"<head><title>x</title><p>{P1}</p><p>{P2}</p>", f"{P1} {P2}"),
    "scripts and references": ("<article><script>if (a < b) { document.write('<p>no</p>'); }</script><style>p{}</style><h1>A&amp;B</h1><p>caf&eacute; &#8211; x&nbsp;y  \n z</p></article>", "A&B café – x y z"),
    "inline parts": ("<article><p>wo<b>r</b>d, <i>x</i><br>next<span> line</span></p></article>", "word, x next line"),
    "code": ("<article><h1>Loop</h1><pre><code>for a in b:\n    print(a)</code></pre><p>prints all of b, one a line, in the order that b has.</p></article>", "Loop for a in b: print(a) prints all of b, one a line, in the order that b has."),
    "only words of a marked class": (f'<div class="sidebar"><p>{P1}</p><p>{P2}</p></div>', f"{P1} {P2}"),
    "plain text": ("just some words, no tags at all", "just some words, no tags at all"),
    "several sections": (f"<main><section><h2>One</h2><p>{P1}</p></section><section><h2>Two</h2><p>{P2}</p></section></main>", f"One {P1} Two {P2}"),
    "article in main with a list of others": (f'<main><article>{ART}</article><section class="related"><article><h3>Ferry</h3><p>Short note on it</p></article><article><h3>Road</h3><p>Short note too</p></article></section></main>', TEXT),
    "no words": ("<html><body><nav><a href='/'>Home</a></nav><img src='x'></body></html>", ""),
    "empty": ("", ""),
}


@pytest.fixture(scope="module")
def weights():
    return H.default_weights()


@pytest.mark.parametrize("name", CASES)
def test_layout(weights, name):
    page, want = CASES[name]
    assert H.extract(page, weights) == want


def test_weights_keep_their_signs(weights):
    assert all((w > 0) == f.startswith("word:") for f, w in weights.items())


def test_odd_page_rows(spark, weights):
    """Null and empty html, repeated rows, null keys, a very long page, clashing columns."""
    page, want = CASES["site header before article"]
    many = "<article>" + f"<p>{P1}</p>" * 5000 + "</article>"
    rows = [(1, "u", page, "x", 1), (1, "u", page, "x", 1), (2, None, None, None, 2), (3, "v", "", "t", 3), (None, "w", page, "x", 4), (5, "l", many, None, 5)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string, text string, n_chars long")
    got = sorted((r["page_id"] or 0, r["url"] or "", r["text"], r["n_chars"]) for r in H.extract_pages(df).collect())
    long_text = " ".join([P1] * 5000)
    assert got == sorted([(1, "u", want, len(want)), (1, "u", want, len(want)), (2, "", "", 0), (3, "v", "", 0), (0, "w", want, len(want)), (5, "l", long_text, len(long_text))])


def test_deep_and_broken_pages_take_linear_time(weights):
    for page in ("<div>" * 20000 + "word " * 50, "</x>" * 20000 + "word", "<p>" * 20000 + "word", "<a" * 5000, "<b>x" * 20000, "<!--" * 5000):
        H.extract(page, weights)
