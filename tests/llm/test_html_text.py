import html
import random
import re

import pytest

from layoutpilot.llm import html_text as H


@pytest.fixture(scope="module")
def weights():
    return H.model()


def test_held_out_accuracy(weights):
    rnd, right, n = random.Random(77), 0, 0
    for _ in range(120):
        page, labels = H.training_page(rnd)
        blocks = H.blocks_of(page)
        for (_, t, _), m in zip(blocks, H.label_pages(weights, [blocks])[0], strict=True):
            right += bool(H.label_of(labels, t)) == bool(m)
            n += 1
    assert right / n > 0.95


def test_given_pages(spark, sf, weights):
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    for r, p in zip(sorted(H.main_text(pages).collect()), sorted(pages.select("page_id", "url", "html").collect()), strict=True):
        inner = re.search(r"<article>(.*)</article>", p.html, re.S)[1]
        want = [" ".join(html.unescape(re.sub(r"<[^>]*>", " ", x)).split()) for x in re.split(r"</?p>|</?h1>", inner)]
        assert r.text == "\n\n".join(x for x in want if x) and r.n_chars == len(r.text)


def test_blocks():
    got = H.blocks_of('<p>a <b>b</b>c<br>d<p>e &amp; &#233;\n f<!-- <p> --><script>"</p>"</script><td>x</table><a href="x>y">l</a> 1 < 2')
    assert [t for _, t, _ in got] == ["a bc d", "e & é f", "x", "l 1 < 2"]
    assert H.blocks_of("") == [] and H.blocks_of("<") == [((), "<", 0)]


def test_edges(spark, weights):
    long = "<article><h1>Title here</h1>" + "<p>Some longer running prose, with commas and an end.</p>" * 6000 + "</article>"
    rows = [(1, "u", None), (2, None, ""), (3, "u", long), (3, "u", long), (None, "u", "<nav><ul><li><a>x</a></li></ul></nav>")]
    out = H.main_text(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()
    by = {r.page_id: r for r in out}
    assert len(out) == 5 and by[1].text == by[2].text == "" and by[None].text == ""
    assert by[3].text.count("prose") >= 5990
    assert H.main_text(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def _long_page(n):
    """Unmarked prose between menus and notices, all in plain divs: only the rest of the page tells what a block is."""
    rnd, parts = random.Random(3), ["<html><body><div><h1>One title of it</h1>"]
    for i in range(n):
        parts.append(f"<p>{H._prose(rnd, 40)}</p>" if i % 97 else f"<ul><li><a href='#'>{H._prose(rnd, 3)}</a></li></ul>")
    return "".join(parts) + "</div><footer><p>the end</p></footer></body></html>"


def test_long_pages_are_read_whole(weights):
    blocks = H.blocks_of(_long_page(9000))
    assert len(blocks) > 2 * 4096
    x = H.vectors(blocks)[:, None]
    fore, back = (H._forward(y, *(weights[k + d] for k in "wub"))[0] for y, d in ((x, "f"), (x[::-1], "b")))
    want = H._sigmoid((fore @ weights["vf"] + back[::-1] @ weights["vb"] + weights["v0"])[:, 0])
    short = H.blocks_of("<article><p>Some words.</p></article>")
    got = H.label_pages(weights, [blocks, short, [], blocks])
    clear = abs(want - 0.5) > 1e-3
    assert ((got[0] == (want >= 0.5)) | ~clear).all() and (got[3] == got[0]).all() and len(got[1]) == 1 and not len(got[2])
    assert abs(H.probabilities(weights, [short, blocks])[1] - want).max() < 1e-3


def test_no_paragraph_of_a_long_article_is_lost(spark, weights):
    page = "<article><h1>Title here</h1>" + "<p>Some longer running prose, with commas and an end.</p>" * 6000 + "</article>"
    out = H.main_text(spark.createDataFrame([(1, "u", page)], "page_id long, url string, html string")).collect()
    assert out[0].text.count("prose") == 6000


def test_time_is_linear_in_the_page():
    import time

    pages = ['<a title="x' * 100_000, "<a x='y" * 130_000, "<div>" * 200_000 + "x", "<b>" * 200_000 + "<p>x" * 50_000, '<a x="' * 150_000 + "\" y='>'", "<" * 1_000_000, "<p>x</b>" * 120_000]
    for page in pages:
        began = time.perf_counter()
        H.vectors(H.blocks_of(page)[:50])
        assert time.perf_counter() - began < 5


def test_text_of_formulas_objects_and_odd_quotes_is_kept():
    got = H.blocks_of("<article><p>Let <math><mi>a</mi></math> be <object data=x>fallback words</object> y</p><p title=it's>one</p><p title=\"open>two<p>three")
    assert [t for _, t, _ in got] == ["Let a be fallback words y", "one", "two", "three"]
    assert [t for _, t, _ in H.blocks_of("<svg><p>never closed<p>b")] == ["never closed", "b"]


def test_every_word_of_a_block_counts():
    base = "one two three four five six seven eight nine".split()
    whole = H.vectors([((), " ".join(base), 0)])
    for i in range(len(base)):
        assert (H.vectors([((), " ".join([*base[:i], "advertisement", *base[i + 1 :]]), 0)]) != whole).any()


def test_results_do_not_depend_on_neighbours(spark, sf, weights):
    pages = [H.blocks_of(r.html) for r in spark.read.parquet(f"{sf}/pages.parquet").select("html").collect()]
    together = H.label_pages(weights, pages)
    for page, marks in list(zip(pages, together, strict=True))[::17]:
        assert (H.label_pages(weights, [page])[0] == marks).all()


def test_other_columns_may_have_any_name(spark, weights):
    df = spark.createDataFrame([(1, "u", "<article><p>Some words of it.</p></article>", 5, "x")], "page_id long, url string, html string, n_chars int, text string")
    assert H.main_text(df).columns == ["page_id", "url", "text", "n_chars"] and H.main_text(df).count() == 1
