"""Pages whose attributes only look like noise."""

from random import Random

import pytest

from varietywin.llm import wrapper_induction
from varietywin.llm.wrapper_induction import extract

LINES = ["Heading", "Some words and a link in a paragraph.", "More words."]
FRAME = '<html{0}><body{1}><main{2}><article{3}><h1>Heading</h1><p{4}>Some words and <a {5}>a link</a> in a paragraph.</p><div{6}><p>More words.</p></div></article></main></body></html>'


@pytest.mark.parametrize(
    "place,value",
    [
        (6, ' style="overflow:hidden"'),
        (5, 'href="/hidden-gems"'),
        (5, 'href="/x?id=share"'),
        (5, "href=/x?id=share"),
        (5, 'data-grid="ad" title="a class=ad b"'),
        (6, ' data-id="ad" ng-class="menu" data-hidden'),
        (0, ' class="cookies gdpr"'),
        (1, ' class="post no-sidebar"'),
        (1, ' class="navigation" id=form'),
        (2, ' role="main" class="search"'),
        (3, ' class="post comments-open"'),
        (6, ' class="layout has-sidebar with-header"'),
    ],
)
def test_content_stays(place, value):
    filled = [""] * 7
    filled[place] = value
    assert extract([FRAME.format(*filled)]) == ["\n\n".join(LINES)]


@pytest.mark.parametrize("value", [" hidden", ' class="post-comments"', " id=ad", " role='navigation'", ' CLASS="Ad box"', ' aria-hidden="true"', ' class="menu open"'])
def test_noise_goes(value):
    assert extract([FRAME.format("", "", "", "", "", "", value)]) == ["\n\n".join(LINES[:2])]


def _site(k, bodies, extra=""):
    """Pages of a site whose class names say nothing."""
    menu = "".join(f'<div class="x3"><a href="/{w}">{w} pages</a></div>' for w in ("news", "shop", "club"))
    return [
        f'<html><body class="a1"><div class="b1">{menu}</div><div class="b2">We use small files to remember you on this site, read on.</div>'
        f'<div class="c1"><div class="c2"><h1>Title {k}-{i}</h1>{body}<div class="c9">Share this story with your friends</div></div></div>{extra}<div class="d1">All rights lie with the owner of site {k}</div></body></html>'
        for i, body in enumerate(bodies)
    ]


def _prose(seed, n):
    words = "river stone window garden letter morning engine paper market silver winter song".split()
    return " ".join(words[(seed * 7 + j * (seed % 5 + 1) + j // 3) % 12] for j in range(n)) + f" number {seed}."


def test_induction_alone_finds_the_article():
    """No name helps: menus are links, notices and shares are constants, articles vary. Recall and precision are whole."""
    bodies = [[_prose(9 * i + j, 12 + (i * j) % 9) for j in range(1 + i % 4)] for i in range(12)]
    pages = _site(1, ["".join(f"<p>{t}</p>" for t in b) for b in bodies])
    want = ["\n\n".join([f"Title 1-{i}", *b]) for i, b in enumerate(bodies)]
    assert extract(pages) == extract(pages, hints=False) == want
    blind = extract(pages, induce=False, hints=False)  # the wrapper decides: without it constants stay
    assert all("Share this story" in t for t in blind) and blind != want


def test_same_text_with_and_without_names(sf):
    """On the given pages the induced wrapper alone gives what names would."""
    import duckdb

    rows = duckdb.sql(f"SELECT regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS h, list(html ORDER BY page_id) FROM '{sf}/pages.parquet' GROUP BY h").fetchall()
    both = [(a, b) for _, html in rows for a, b in zip(extract(html), extract(html, hints=False))]
    assert sum(a == b for a, b in both) >= 0.95 * len(both)


def test_records_around_a_constant_go():
    """Reader comments that no name marks: each record repeats the same field."""
    thread = "".join(f'<div class="q1"><div class="q2">{{{k}}}</div><div class="q3">Answer</div></div>' for k in range(3))
    bodies = [f"<p>{_prose(31 * i, 40)}</p><div class=\"q0\">" + thread.format(*(_prose(100 + 7 * i + k, 6) for k in range(3))) + "</div>" for i in range(10)]
    texts = extract(_site(2, bodies))
    assert all(t == f"Title 2-{i}\n\n{_prose(31 * i, 40)}" for i, t in enumerate(texts))


@pytest.mark.parametrize("n,copies", [(7, 4), (128, 70)])
def test_edited_copies_are_one_witness(n, copies):
    shared = [_prose(5, 30), _prose(6, 25), _prose(8, 35)]
    bodies = [[*shared, _prose(1000 + i, 60)] if i < copies else [_prose(50 * i, 30), _prose(50 * i + 1, 20)] for i in range(n)]
    texts = extract(_site(3, ["".join(f"<p>{t}</p>" for t in b) for b in bodies]))
    for i, b in enumerate(bodies):
        assert all(t in texts[i] for t in b)


@pytest.mark.parametrize(
    "page,want",
    [
        ('<html><body class="single right-sidebar"><article><h1>T</h1><p>Some words.</p></article></body></html>', "T\n\nSome words."),
        ('<html><body><div class="post share-enabled"><p>Body of the post.</p></div></body></html>', "Body of the post."),
        ('<p>one <span class="ad-free">x</span> two</p>', "one x two"),
        ("<div>" * 100_000 + "deep", "deep"),
        ("<blockquote>" * 50_000 + "deep<p>low", "deep\n\nlow"),
        ('<a title="' * 100_000, '<a title="' * 100_000),
        ('<p title="a > b">kept</p><p title="<b>">too</p>', "kept\n\ntoo"),
        ("", ""),
        ("<p>", ""),
        ("no markup &amp; none", "no markup & none"),
    ],
)
def test_single_pages(page, want):
    assert extract([page]) == [want]


def test_large_page():
    page = "<article>" + "<p>some words in a paragraph</p><h2>x</h2>" * 30_000 + "</article>"
    assert extract([page, None, page])[0].count("\n\n") == 59_999


class _Plain:
    def __init__(self, label, *kids):
        self.label, self.kids = label, list(kids)


def test_wide_lists_of_children_get_the_best_match():
    left = _Plain("body", _Plain("x"), *(_Plain(c) for _ in range(300) for c in "pq"))
    right = _Plain("body", *(_Plain(c) for _ in range(300) for c in "pq"), _Plain("x"))
    size, pairs = wrapper_induction.tree_match(left, right)
    assert size == len(pairs) == 601 and all(a.label == b.label for a, b in pairs)
    number = {id(k): i for node in (left, right) for i, k in enumerate(node.kids)}
    assert sorted((number[id(a)], number[id(b)]) for a, b in pairs[1:]) == [(k + 1, k) for k in range(600)]


def _random_tree(random, depth):
    kids = [_random_tree(random, depth - 1) for _ in range(random.randrange(6))] if depth else []
    return _Plain(random.choice("ab"), *kids)


def _plain_size(a, b):
    if a.label != b.label:
        return 0
    best = [[0] * (len(b.kids) + 1) for _ in range(len(a.kids) + 1)]
    for i, u in enumerate(a.kids):
        for j, v in enumerate(b.kids):
            best[i + 1][j + 1] = max(best[i][j + 1], best[i + 1][j], best[i][j] + _plain_size(u, v))
    return best[-1][-1] + 1


def test_tree_match_is_the_best():
    random = Random(7)
    for _ in range(60):
        a, b = (_Plain("root", *(_random_tree(random, 2) for _ in range(random.randrange(9)))) for _ in range(2))
        size, pairs = wrapper_induction.tree_match(a, b)
        assert size == len(pairs) == _plain_size(a, b)
