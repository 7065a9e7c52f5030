import html as H
import math
import re
import time

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from audience.llm.html_text import BLOCKS, Page, extract, extract_pages


def test_given_pages(spark, sf):
    """On the given pages the article element is the truth."""
    rows = {r.page_id: r for r in spark.read.parquet("/root/testdata/sf0.01/pages.parquet").collect()}
    for r in extract_pages(spark.read.parquet("/root/testdata/sf0.01/pages.parquet")).collect():
        source = rows[r.page_id].html
        body = re.search(r"<article>(.*?)</article>", source, re.S)[1]
        want = [" ".join(H.unescape(re.sub("<[^>]*>", " ", b)).split()) for b in re.split(r"</?(?:p|h1)>", body)]
        assert r.text == "\n\n".join(b for b in want if b)
        assert r.n_chars == len(r.text) and r.url == rows[r.page_id].url


NOISE = '<nav><a href="/">Home</a><a href="/b">More links here</a></nav>'
PARA = "This is a long sentence of the article that has many words, and it goes on for a while. " * 3


@pytest.mark.parametrize(
    "source, want",
    [
        (None, ""),
        ("", ""),
        ("   ", ""),
        ("plain words", "plain words"),
        ("<p>one<p>two &amp; t\n w&nbsp;o", "one\n\ntwo & t w o"),
        (f'<html><head><title>T</title></head><body>{NOISE}<div id="content"><h2>Head</h2><p>{PARA}</p><p>{PARA}<b>bold</b></p></div><div class="sidebar"><p>Side words {PARA}</p></div><footer>Foot</footer></body></html>', f"Head\n\n{PARA.strip()}\n\n{PARA}bold"),
        (f'<body>{NOISE}<article><header><h1>Title</h1></header><p>{PARA}</p><aside>no</aside><form><input value="x>y">no</form><div class="comments"><p>{PARA}</p></div><ul><li>a<li>b</ul></article>', f"Title\n\n{PARA.strip()}\n\na\n\nb"),
        (f"<body><article><p>x &lt;b&gt; {PARA}<script>var a='</p>';</script><style>p{{}}</style><!-- <p>no</p> -->end</article><p cla", f"x <b> {PARA}end"),
        (f'<body><div class="wrap"><div class="cookie-notice">We use cookies</div><div><p>{PARA}</p><p>short</p></div></div>', f"{PARA.strip()}\n\nshort"),
    ],
)
def test_cases(source, want):
    assert extract(source) == want


def test_deep_and_long():
    assert extract("<div>" * 5000 + "deep" + "</div>" * 5000) == "deep"
    assert len(extract("<body><article>" + f"<p>{PARA}</p>" * 3000)) > 500_000


def test_rows(spark):
    df = spark.createDataFrame([(1, "u", "<p>x", "q", 5), (1, "u", "<p>x", "q", 5), (None, None, None, None, None)], "page_id bigint, url string, html string, text string, N_CHARS int")
    assert sorted((tuple(r) for r in extract_pages(df).collect()), key=str) == sorted([(1, "u", "x", 1), (1, "u", "x", 1), (None, None, "", 0)], key=str)
    assert extract_pages(df.limit(0)).count() == 0


def test_density_decides_without_names():
    """Neutral class names, no article: lists of links go wherever they stand, short paragraphs stay."""
    links = "".join(f'<li><a href="/{k}">Item number {k}</a></li>' for k in range(12))
    thin = "".join(f'<div><a href="/{k}">Read story {k} here</a></div>' for k in range(6))
    page = f'<body><div class="a"><div class="b"><ul>{links}</ul></div><div class="c"><h2>Head</h2><p>{PARA}</p><p>{PARA}</p><div class="d">{thin}</div><p>short</p></div><div class="e">{thin}</div></div></body>'
    assert extract(page) == f"Head\n\n{PARA.strip()}\n\n{PARA.strip()}\n\nshort"


@pytest.mark.parametrize(
    "source, want",
    [
        (f'<body><div class="post-header"><h1>Title</h1></div><div class="post"><p>{PARA}</p><p>{PARA}</p></div></body>', f"Title\n\n{PARA.strip()}\n\n{PARA.strip()}"),
        (f'<body><nav><a href="x">Home</a></nav><div class="side-by-side"><p>{PARA}</p><p>{PARA}</p></div></body>', f"{PARA.strip()}\n\n{PARA.strip()}"),
        (f'<body><main><p>{PARA}</p><p class="share-price">The price fell by ten.</p></main></body>', f"{PARA.strip()}\n\nThe price fell by ten."),
        (f'<body><main><p>{PARA}</p><p>{PARA}</p><ul><li><a href="1">Another story is here</a></li><li><a href="2">Another story is there</a></li></ul></main></body>', f"{PARA.strip()}\n\n{PARA.strip()}"),
        (f'<body><form action="x"><div><p>{PARA}</p><p>{PARA}</p></div><input></form></body>', f"{PARA.strip()}\n\n{PARA.strip()}"),
        (f'<body><div class="header overlay"><p>{PARA}</p><p>{PARA}</p></div><p class="page-footer">Foot</p></body>', f"{PARA.strip()}\n\n{PARA.strip()}"),
        (f'<body><div class="x"><p>{PARA}</p></div><div class="commentList"><p>{PARA * 3}</p></div><form><p>Name and mail</p></form></body>', PARA.strip()),
        ("<div>" * 10 + "x", "x"),
    ],
)
def test_names_help_at_most(source, want):
    assert extract(source) == want


@pytest.mark.parametrize("unit", ["<b>", "<i><div><b>", "<p><b>", "<li><b>", "<td><i>", "<header>", '<a href="', "<a '\">x", "</", "<!--", "<option><b>", "<table><tr><td>"])
def test_broken_pages_take_linear_time(unit):
    began = time.process_time()
    extract(unit * 50_000 + "x" + "</i>" * 50_000)
    assert time.process_time() - began < 10


LEAVES = st.sampled_from(["one two", "a longer run of words, with more of them", "", "x " * 40])


def _tree(inner):
    tag = st.sampled_from(["div", "section", "p", "b", "a", "li"])
    return st.one_of(LEAVES, st.tuples(tag, st.lists(inner, max_size=4)))


@settings(max_examples=80, deadline=None)
@given(st.recursive(LEAVES, _tree, max_leaves=14))
def test_densities_against_the_definition(tree):
    """Characters a tag, adjusted for links, and sums over block children, computed from the tree itself."""

    def write(t):
        return t if isinstance(t, str) else f"<{t[0]}>{''.join(map(write, t[1]))}</{t[0]}>"

    def nested(t, block=False):
        """Whether the parser would see this tree: no block in p, no li or a in itself."""
        return isinstance(t, str) or all(nested(c) for c in t[1]) and not (t[0] in ("p", "li", "a", "b") and any(not isinstance(c, str) and _has(c, BAD[t[0]]) for c in t[1]))

    def _has(t, tags):
        return not isinstance(t, str) and (t[0] in tags or any(_has(c, tags) for c in t[1]))

    BAD = {"p": {"div", "section", "p", "li"}, "li": {"li"}, "a": {"a", "div", "section", "p", "li"}, "b": {"div", "section", "p", "li", "b"}}
    if not nested(tree):
        return

    def count(t, linked=False):
        """(characters, of links, tags below, link tags below)"""
        if isinstance(t, str):
            n = len("".join(t.split()))
            return n, n * linked, 0, 0
        inside = linked or t[0] == "a"
        parts = [count(c, inside) for c in t[1]]
        kids = [c for c in t[1] if not isinstance(c, str)]
        return (sum(p[0] for p in parts), sum(p[1] for p in parts), sum(p[2] for p in parts) + len(kids), sum(p[3] for p in parts) + sum(inside or k[0] == "a" for k in kids))

    whole = ("body", [tree])
    all_chars, all_links, *_ = count(whole)

    def density(t, linked):
        c, lc, tags, link_tags = count(t, linked)
        if not c:
            return 0.0
        base = math.log(c / max(1, c - lc) * lc + all_links / max(1, all_chars) * c + math.e)
        return c / max(1, tags) * math.log(max(1.0, c / max(1, lc) * max(1, tags) / max(1, link_tags))) / max(1e-3, math.log(base))

    found = []

    def walk(t, linked=False):
        if not isinstance(t, str):
            inside = linked or t[0] == "a"
            found.append((t[0], density(t, linked), sum(density(c, inside) for c in t[1] if not isinstance(c, str) and c[0] in BLOCKS)))
            for c in t[1]:
                walk(c, inside)

    walk(whole)
    page = Page(f"<body>{write(tree)}</body>")
    got, sums = page.densities()
    assert [(page.tag[k], pytest.approx(got[k]), pytest.approx(sums[k])) for k in range(1, len(page.tag))] == found
