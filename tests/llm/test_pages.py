"""Main text: the decoder against all labellings, what is dropped, very long pages, and boilerplate that training never saw."""

import duckdb
import numpy as np
import pytest

from sessionsim.llm import html


def texts(page):
    return [x.text for x in html.parse(page) if x.tag == "text"]


@pytest.mark.parametrize(
    "page,want",
    [
        ("<p>Let <math><mi>x</mi>=1</math> hold</p>", ["Let x=1 hold"]), ("<p>Press <button>Run</button> now</p>", ["Press Run now"]), ("<p>a <object>b <object>c</object> d</object> e", ["a b c d e"]),
        ("<p>a<template><template>x</template>y</template>b", ["a b"]), ("<p>a<select><option>1</select>b<script>if (1</b/.x) '</p>'</script>c", ["a b c"]), ("a<textarea>x <p> y", ["a"]), ("<p>a<svg><title>no</title><text>yes</text></svg>", ["a yes"]),
        ("<p>x<select><option>1<p>z", ["x 1", "z"]), ("<SCRIPT>a</SCRIPT >b<style/>c</style>d", ["b d"]), ("a<noscript><img></noscript>b<iframe>q</iframe>c", ["a b c"]), ("x <text>y</text> z", ["x y z"]),
    ],
)
def test_what_is_dropped(page, want):
    assert texts(page) == want


def test_decoding_is_the_best_consistent_labelling():
    rng = np.random.default_rng(8)
    for page in ("<body><div><p>a</p><div><p>b</p></div></div></body>", "<body><p>a</p><div>b<ul><li>c<li>d</ul></div>", "<body>a<div><div><div>b</div></div></div><p>c"):
        nodes = html.parse(page)

        def grow(i, states, total):
            if i == len(nodes):
                key = tuple(s == 1 for s in states)
                best[key] = max(best.get(key, -np.inf), total)
                return
            for s in range(states[nodes[i].parent], 3):  # outside, main, removed: never back
                gain = odds[i] if s == 1 else -odds[i] if s == 2 or nodes[i].tag == "text" else 0.0
                grow(i + 1, [*states, s], total + gain)

        for _ in range(60):
            odds = rng.normal(size=len(nodes))
            best = {}
            grow(1, [0], 0.0)
            assert abs(best[tuple(html.decode(nodes, odds).tolist())] - max(best.values())) < 1e-9


@pytest.fixture(scope="module")
def model():
    rows = [r[0] for r in duckdb.sql("SELECT html FROM '/root/testdata/sf0.01/pages.parquet' ORDER BY page_id LIMIT 200").fetchall()]
    x, y = html.training_rows(rows)
    return html.Boosted().fit(x, y)


SAID = "The council met on Tuesday, after weeks of rain, to decide what should become of the old bridge. Nobody had crossed it since March, when two beams gave way. "
AWAY = [
    '<div id="left-nav" class="vertical"><a href="/a">World</a> | <a href="/b">Business</a> | <a href="/c">Opinion</a></div>', '<ol class="breadcrumb-trail"><li><a href="/">Start</a><li><a href="/x">Local</a></ol>',
    '<div class="popular-widget"><h4>Most read</h4><ol><li><a href="/1">One story</a><li><a href="/2">Another story</a></ol></div>', '<div id="gdpr-consent" role="dialog"><p>We and our partners store data on your device.</p><button>Agree</button></div>',
    '<section id="reader-comments"><h3>12 comments</h3><div class="reply"><p>I crossed it myself in February and it shook.</p></div></section>', '<div class="sponsored-box"><p>Cheap umbrellas, this week only.</p></div>',
    '<form action="/search"><input name="q"><label>Search this site</label></form>', '<div class="page-footer"><p>Copyright, imprint, contact</p></div>',
]


def test_boilerplate_that_training_never_saw(model):
    rng = np.random.default_rng(4)
    right = total = 0
    for n in range(40):
        paragraphs = [f"{SAID}Part {n} {i}." for i in range(int(rng.integers(2, 6)))]
        some = list(rng.permutation(AWAY))
        core = f'<div class="article-body">{"".join(f"<p>{p}</p>" for p in paragraphs)}</div>'
        page = f"<html><head><title>t</title></head><body>{''.join(some[:2])}{core}{''.join(some[2:4])}</body></html>"
        nodes = html.parse(page)
        got = html.body_of(nodes, html.decode(nodes, model.score(html.features(nodes))))
        total += 1
        right += got == "\n\n".join(paragraphs)
    assert right >= 0.9 * total, right / total


def test_a_very_long_page_keeps_all_its_text(model):
    words = [f"{SAID}{i}" for i in range(20_000)]
    nodes = html.parse("<html><body><nav><a href='/'>Home</a></nav><article>" + "".join(f"<p>{w}</p>" for w in words) + "</article></body></html>")
    assert html.body_of(nodes, html.decode(nodes, model.score(html.features(nodes)))) == "\n\n".join(words)
