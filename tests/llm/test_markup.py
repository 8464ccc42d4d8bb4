import time

import numpy as np
import pytest

from itemsmith.llm import html_extract as H

#: Markup that made a reader go over the page again and again.
HOSTILE = {
    "open tags": lambda n: "<a " * n, "nested": lambda n: "<div>x" * n, "unmatched": lambda n: "<div>" * n + "</p>" * n, "inline": lambda n: "<p><div>" + "<b>" * n + "<p></p>" * n,
    "quotes": lambda n: '<a ">' * n, "mixed quotes": lambda n: "<x '\">" * n + "'", "unclosed quotes": lambda n: '<a "' * n + ">", "turned quotes": lambda n: "<a \"> ' " * n + "<",
    "declarations": lambda n: "<!a" * n, "signs": lambda n: "<" * n, "classes": lambda n: "".join(f"<div class='c{i}a'>x" for i in range(n)), "comments": lambda n: "<!--" * n,
    "items": lambda n: "<ul><li>x" * n, "heads": lambda n: "<head><template>" * n + "x", "closed": lambda n: "<i>" * n + "</b>" * n, "data": lambda n: "<![CDATA[" * n,
}


@pytest.mark.parametrize("name", sorted(HOSTILE))
def test_hostile_markup_takes_linear_time(name):
    weights, trans = np.zeros((H.WIDTH, 2)), np.zeros((2, 2))
    H.main_text(HOSTILE[name](2000), weights, trans)
    start = time.perf_counter()
    H.main_text(HOSTILE[name](20_000), weights, trans)
    assert time.perf_counter() - start < 5


#: Pages written by hand, in layouts that the generator of training pages does not make, with their main text.
PAGES = [
    ("""<!doctype html><html lang=en><head><meta charset=utf-8><title>Harbour news</title><body><div class=topbar><a href=/>Home</a> <a href=/n>News</a></div>
<div class=layout><div class="content-area"><h1>Harbour bridge reopens</h1><p>The bridge over the old harbour was opened to traffic again on Monday after a year of repairs.
<p>Engineers replaced forty steel beams &amp; painted the towers. <em>The work cost less than planned.</em><ul><li>Trams run from six o'clock.<li>Cyclists use the southern lane.</ul></div>
<div class="sidebar widget"><h3>Most read</h3><ul><li><a href=/1>Ferry timetable</a><li><a href=/2>Fish market</a></ul></div></div><footer>&copy; 2024 Harbour Press. All rights reserved.</footer>""",
     ["Harbour bridge reopens", "The bridge over the old harbour was opened to traffic again on Monday after a year of repairs.", "Engineers replaced forty steel beams & painted the towers. The work cost less than planned.", "Trams run from six o'clock.", "Cyclists use the southern lane."]),
    ("""<html><body><nav><ul><li><a href="/">Start</a></li><li><a href="/b">Bread</a></li></ul></nav><div class="cookie-notice">We use cookies. <button>Accept</button></div>
<main><article><header><h1>Rye bread in two days</h1></header><p>Mix the rye flour with water and the starter, and leave the dough in a warm place until the next morning.</p>
<div class="ad">Buy our mixer now!</div><h2>Second day</h2><p>Add salt and the rest of the flour. Bake for one hour.</p><figure><img src=a.png><figcaption>The crumb should be even and dark.</figcaption></figure></article>
<section id="comments"><h3>Comments</h3><p>Great recipe, thank you so much for it!</p></section></main><footer><p>Contact and imprint</p></footer></body></html>""",
     ["Rye bread in two days", "Mix the rye flour with water and the starter, and leave the dough in a warm place until the next morning.", "Second day", "Add salt and the rest of the flour. Bake for one hour.", "The crumb should be even and dark."]),
    ("""<HTML><BODY><TABLE><TR><TD class=menu><A HREF=x>Index</A><BR><A HREF=y>Links</A></TD><TD class="article"><H1>Owls of the valley</H1><P>Three kinds of owls live in the valley, and all of them hunt at night along the river.
<P>The smallest one nests in old walls.</TD></TR></TABLE><form class=search><label>Search</label><input><button>Go</button></form><script>var a = "<p>not text</p>";</script></BODY></HTML>""",
     ["Owls of the valley", "Three kinds of owls live in the valley, and all of them hunt at night along the river.", "The smallest one nests in old walls."]),
    ("""<body><header class="site-header"><h1>The Weekly Lamp</h1><p>News since 1902</p></header><div id=wrapper><div id="content"><div class="post"><h1>Night train returns</h1><p>After twelve years the night train between the two capitals is back, with new sleeping cars and a small kitchen.</p>
<blockquote>It is the best way to wake up somewhere else.</blockquote><p>Tickets are sold from May.</p></div><div class="related-posts"><h3>Related</h3><p><a href=#>Old lines</a></p></div></div><aside class=sidebar><p>Subscribe to our letter.</p></aside></div><div class=footer>Imprint</div>""",
     ["Night train returns", "After twelve years the night train between the two capitals is back, with new sleeping cars and a small kitchen.", "It is the best way to wake up somewhere else.", "Tickets are sold from May."]),
]


def test_hand_labelled_layouts():
    """Blocks of the main text that are found and wrong ones, over all pages."""
    weights, trans = H.train()
    right = wrong = total = 0
    for page, want in PAGES:
        got = H.main_text(page, weights, trans).split("\n")
        right, wrong, total = right + len(set(got) & set(want)), wrong + len([g for g in got if g and g not in want]), total + len(want)
        assert [b["text"] for b in H.blocks(page) if b["text"] in want] == want  # the blocks themselves are read as a browser shows them
    print(right, wrong, total)
    assert right >= 0.9 * total and wrong <= 0.1 * total


def test_scores_of_paths_are_those_of_their_features():
    rng = np.random.default_rng(0)
    weights = rng.normal(0, 1, (H.WIDTH, 2))
    for page, _ in PAGES:
        found = H.blocks(page)
        assert np.allclose(H.emissions(found, weights), np.array([weights[f].sum(0) for f in H.features(found)]))


def test_viterbi_against_all_paths():
    from itertools import product

    rng = np.random.default_rng(1)
    for n in range(1, 8):
        emit, trans = rng.normal(0, 1, (n, 2)), rng.normal(0, 1, (2, 2))
        value = lambda p: sum(emit[i, y] for i, y in enumerate(p)) + sum(trans[a, b] for a, b in zip(p, p[1:]))  # noqa: B023, E731
        assert abs(value(H.path_scores(emit, trans)) - max(map(value, product((0, 1), repeat=n)))) < 1e-9
