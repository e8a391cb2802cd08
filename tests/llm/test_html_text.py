import itertools
import random

import pytest

from pairjoin.llm.html_text import main_text, minimum_cut, page_texts

PAGE = """<html><head><title>T</title><style>p{}</style><script>var a="</p>";</script></head><body>
<header><a href=x>Home</a> The site of the day</header><nav><ul><li><a href=/a>a</a></li></ul></nav>
<div class="cookie-notice">We use cookies, please accept them all, thanks for it.</div>
<main><article><header><h1>Title &amp; more</h1></header><p>First  para with <b>bold</b>text,<br>and so on&nbsp;and on.
<ul><li>one<li>two</ul><aside>See also: other things, which are long enough to be text.</aside>
<form><label>Mail address, please, for our letter</label><input></form><p>Short.
<section class="comments"><p>I think this is a nice article, really, one of the best.</p></section></article></main>
<div id="sidebar"><p>Some text, in a sidebar, which is long enough to pass.</p></div><footer>&copy; 2020</footer></body></html>"""


def test_article_only():
    assert main_text(PAGE) == "Title & more First para with boldtext, and so on and on. one two Short."


@pytest.mark.parametrize(
    "page,text",
    [
        (None, ""),
        ("", ""),
        ("<p></p><!-- x -->", ""),
        ("no markup at all, only words &lt;here&gt; in a row", "no markup at all, only words <here> in a row"),
        ("<div class=menu><a href=1>x</a></div><div><p>A sentence of the page, with several words in it.</p><p>Yes.</p></div>", "A sentence of the page, with several words in it. Yes."),
        ("<p>unclosed <b>bold<p>next, with a few more words to be a sentence", "unclosed bold next, with a few more words to be a sentence"),
        ('<p title="a > b">quoted > attribute, with enough words to be kept here</p>', "quoted > attribute, with enough words to be kept here"),
    ],
)
def test_small_pages(page, text):
    assert main_text(page) == text


def test_minimum_cut_is_least():
    rng = random.Random(5)
    for _ in range(300):
        n = rng.randint(1, 7)
        cost = [round(rng.uniform(-3, 3), 3) for _ in range(n)]
        edges = [(a, b, round(rng.uniform(0, 2), 3)) for a in range(n) for b in range(a) if rng.random() < 0.5]

        def total(label, cost=cost, edges=edges):
            own = sum(c if k and c > 0 else -c if not k and c < 0 else 0 for c, k in zip(cost, label, strict=True))
            return own + sum(w for a, b, w in edges if label[a] != label[b])

        best = min(map(total, itertools.product([False, True], repeat=n)))
        assert abs(total(minimum_cut(cost, edges)) - best) < 1e-6


def test_long_and_deep_pages():
    assert len(main_text("<article>" + "<p>word and word, again and again, to the end.</p>" * 3000)) > 100_000
    assert main_text("<div>" * 3000 + "a sentence that is deep, but still a sentence, you see") != ""


def test_query_rows(spark):
    pages = spark.createDataFrame([(1, "u", PAGE, "x"), (2, None, None, "y"), (None, "u", "<p>é</p>", "z")], "page_id long, url string, html string, text string")
    got = {r["page_id"]: r for r in page_texts(pages).collect()}
    assert got[2]["text"] == "" and got[2]["n_chars"] == 0 and got[1]["n_chars"] == len(main_text(PAGE))
    assert page_texts(pages.limit(0)).count() == 0


ARTICLE = "<h1>Title of it</h1><p>This is a sentence of the article, with several words in it, and more.</p><p>And a second one, as long as the first, which goes on for a while.</p>"
TEXT = "Title of it This is a sentence of the article, with several words in it, and more. And a second one, as long as the first, which goes on for a while."
FORM = "<form><p>Give us your mail address, please, and we shall send you letters about all the news.</p><label>Mail</label></form>"
THREAD = "".join(f"<article class=comment><p>I think this is a nice article number {i}, really, one of the best ones I have read in a year or two.</p></article>" for i in range(12))


def test_forms_and_threads_go_however_deep_in_the_text():
    deep = '<main class=content><article class=post><div class=entry-content><div class=article-body><div class="story text">'
    assert main_text(f"<body>{deep}{ARTICLE}{FORM}</div></div></div></article></main></body>") == TEXT
    assert main_text(f"<body><main><article>{ARTICLE}<section class=comments>{THREAD}</section></article></main></body>") == TEXT
    short = "<h1>T is short</h1><p>One short paragraph, of a few words only, for all.</p>"
    page = f'<body class="has-sidebar"><div class="post no-sidebar">{short}</div><section id="comments"><h2>Comments</h2>{THREAD}</section></body>'
    assert main_text(page) == "T is short One short paragraph, of a few words only, for all."


@pytest.mark.parametrize("wrapper", ['div class="has-sidebar"', 'div class="no-comments"', 'div class="notice-closed"', 'div class="sidebar-open widget-area"', "form id=f action=x", 'div id="page-with-ads" class="sidebar"'])
def test_what_wraps_the_page_says_nothing_of_it(wrapper):
    page = f"<body><{wrapper}><nav><a href=1>x</a></nav><article>{ARTICLE}</article><footer>The end of the page, with its copyright notice, and so on.</footer></{wrapper.split()[0]}></body>"
    assert main_text(page) == TEXT


def test_links_are_seen_through_any_number_of_elements():
    inner = "<span>" * 9
    from pairjoin.llm.html_text import blocks_of

    blocks, _ = blocks_of(f"<div><a href=x>{inner}all of this is a link</a></div>")
    assert blocks[0].linked == 1


def test_work_per_tag_is_bounded():
    import time

    began = time.time()
    assert main_text("<div>" * 25_000 + "a sentence that is deep, but still a sentence, you see" + "</b>" * 25_000)
    assert main_text("<b>" * 25_000 + "<p>word and word, again and again, to the end.</p>" * 5_000)
    main_text("<a '" * 20_000 + "x")
    assert time.time() - began < 10


def test_weights_are_those_learnt_and_hold_on_other_pages():
    import numpy as np

    from pairjoin.llm import html_text, html_training

    assert np.abs(html_training.fit() - html_text.WEIGHTS).max() <= 0.0051
    held = kept = wrong = chrome = 0
    for page in html_training.pages(300, seed=7):
        text = main_text(page)
        blocks, _ = html_text.blocks_of(page)
        own = [b for b in blocks if html_training.MARK in b.text]
        rest = [b for b in blocks if html_training.MARK not in b.text]
        held, kept = held + len(own), kept + text.count(html_training.MARK)
        chrome, wrong = chrome + len(rest), wrong + sum(len(b.text) > 30 and b.text in text for b in rest)
    assert kept >= 0.97 * held and wrong <= 0.05 * chrome


def test_repeated_rows(spark):
    pages = spark.createDataFrame([(1, "u", PAGE)] * 3, "page_id long, url string, html string")
    assert len({r["text"] for r in page_texts(pages).collect()}) == 1
