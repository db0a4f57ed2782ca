"""Main text: the curve decides, broken markup keeps its text, hostile pages take linear time."""

import random
import re
import time

import pytest

from lockgraph.llm import html_main

WORDS = "lorem ipsum dolor sit amet consectetur adipiscing elit sed do eiusmod tempor".split()


def say(rng, n):
    return " ".join(rng.choices(WORDS, k=n)).capitalize() + "."


def page_of(rng, mark):
    """(html, main text): a page whose parts are known."""
    title, paragraphs = say(rng, 6), [say(rng, rng.choice([1, 3, 20, 60])) for _ in range(rng.randrange(2, 9))]
    paragraphs[0] = say(rng, 40)
    menu = "".join(f"<li><a href='/{i}'>{say(rng, 2)}</a></li>" for i in range(rng.randrange(3, 9)))
    body = [f"<h1>{title}</h1>"]
    for i, p in enumerate(paragraphs):
        body.append(f"<p>{p}</p>" if i % 2 else f"<p><b>{p[: len(p) // 2]}</b>{p[len(p) // 2 :]}")
        if i == 1:
            body.append(f"<aside>{say(rng, 30)}</aside>")
    inside = "".join(body)
    wrapped = {"article": f"<article>{inside}</article>", "main": f"<div><main>{inside}</main></div>", "plain": f"<div><div>{inside}</div></div>"}[mark]
    comments = f"<div class='comment-list'><p>{say(rng, 50)}</p></div>"
    html = (f"<html><head><title>{title}</title><script>var a='<p>{say(rng, 9)}</p>';</script></head><body><nav><ul>{menu}</ul></nav>"
            f"<div class='ad'>{say(rng, 12)}</div>{wrapped}{comments}<form>{say(rng, 9)}<input></form><footer><p>{say(rng, 8)}</p></footer></body></html>")
    return html, " ".join([title, *paragraphs])


@pytest.mark.parametrize("mark", ["article", "main", "plain"])
def test_pages_with_known_parts(mark):
    rng = random.Random(5)
    for _ in range(200):
        html, want = page_of(rng, mark)
        assert html_main.main_text(html) == want


def test_the_curve_decides(monkeypatch):
    rng = random.Random(6)
    pages = [page_of(rng, mark)[0] for mark in ("article", "main", "plain") for _ in range(30)]
    before = [html_main.main_text(p) for p in pages]
    monkeypatch.setattr(html_main, "surges", lambda weights, window=3: [(0, len(weights))])
    assert not any(html_main.main_text(p) == b for p, b in zip(pages, before, strict=True))


def test_surges_and_dives():
    assert html_main.surges([]) == [] and html_main.surges([0, 0, 0]) == []
    assert html_main.surges([1, 0, 0, 0, 90, 40, 3, 0, 0, 0, 1]) == [(4, 7)]  # the lone short lines are no surge
    assert html_main.surges([90, -5, 2, -5, -5, -5, 2]) == [(0, 1), (2, 3)]  # a short dive is bridged, a long one is not
    assert html_main.surges([90, 0, 40, 0]) == [(0, 3)]  # a line of links amid text stays


BROKEN = [
    ("<p>One</p><svg><path d='x'><p>two</p><p>three", "One two three"),
    ("<p>One</p><select><option>no<p>two</p>", "One two"),
    ("<article><p>One</p><script>var x = 1; <p>two</p></article>", "One two"),
    ("<article><a href=\"foo>one</a><p class=\"x\">two</p></article>", "one two"),
    ("<article><p title='it>one <b>two</b></p></article>", "one two"),
    ("<article><p title=\"a > b\">one</p></article>", "one"),
    ("<article><!-- never closed><p>one</p></article>", "one"),
    ("<article><p>a < b and c > d &lt;i&gt; &amp;amp; &nbsp;x</p></article>", "a < b and c > d <i> &amp; x"),
    ("<title>no</title><p>text before any body", "text before any body"),
    ("<head><title>no</title><p>a head that never ends</p>", "a head that never ends"),
    ("<article><div class='post-header'><h1>Head</h1></div><section id='related-work'>work</section><div class='comment-list'>no</div></article>", "Head work"),
    ("<main><p>Text</p><article class='comment'>no</article></main>", "Text"),
    ("<article>&#99999999999; &#x41; &#00000000000065;</article>", "� A A"),
]


def test_broken_markup_keeps_its_text():
    for page, want in BROKEN:
        assert html_main.main_text(page) == want, page


def test_blocks_dropped_for_their_class_are_counted():
    page = "<div><p>" + "Body text. " * 10 + "</p><div class='newsletter'>" + "Sign up now. " * 5 + "</div><p>More.</p></div>"
    assert html_main.read_page(page) == ("Body text. " * 10 + "More.", 1)


HOSTILE = ["<" * 400_000, "<a" * 200_000, '<a "x>" ' * 50_000, '<a href="foo>text</a> ' * 20_000, "<svg>" * 80_000, "<div>" * 60_000 + "</span>" * 60_000,
           "&#" + "9" * 400_000 + ";", "&#" + "0" * 400_000 + "65;", "<p>a" * 60_000, "<ul><li>a" * 30_000, "<!--" * 100_000, "<p " + "a " * 200_000 + ">x"]


@pytest.mark.parametrize("page", HOSTILE, ids=lambda p: p[:9])
def test_hostile_pages_take_linear_time(page):
    began = time.process_time()
    html_main.main_text(page)
    assert time.process_time() - began < 8


def test_rows_of_a_table(spark):
    rng = random.Random(7)
    rows = [(i // 2, "u", page_of(rng, "plain")[0], "clash") for i in range(10)]
    rows += [rows[0], (None, None, None, None), (7, "", "", ""), (8, "u", "<article>" + "<p>long text</p>" * 50_000, "clash")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string, text string").repartition(3)
    got = html_main.extract(df)
    assert got.columns == ["page_id", "url", "text", "n_chars", "n_listed"]
    want = sorted((str(i), str(u), html_main.main_text(h), len(html_main.main_text(h))) for i, u, h, _ in rows)
    assert sorted((str(r[0]), str(r[1]), r[2], r[3]) for r in got.collect()) == want
    assert html_main.extract(df.limit(0)).count() == 0


def test_given_pages_against_their_own_markup(spark):
    """The given pages all have one article of headings and paragraphs: its text, read by a plain pattern."""
    import html

    for r in spark.read.parquet("/root/testdata/sf0.01/pages.parquet").collect():
        article = re.search(r"<article>(.*)</article>", r["html"], re.S)[1]
        blocks = [re.sub(r"\s+", " ", html.unescape(b)).strip() for b in re.split(r"</?(?:h1|p|br)>", article.replace("<b>", "").replace("</b>", ""))]
        assert html_main.main_text(r["html"]) == " ".join(b for b in blocks if b)
