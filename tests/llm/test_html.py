"""op3: whole articles on several page templates, defined cases of the table, and linear time."""

import time

import pytest
from pyspark.sql import functions as F

from deepsample.llm import common, html

P = "A first paragraph, with text, that counts, and goes on for long enough."


def _templates(blocks):
    """The same article in pages of different make."""
    body = "".join(f"<p>{b}</p>" for b in blocks[1:])
    title, talk = f"<h1>{blocks[0]}</h1>", f"<p>{P} Thanks a lot, reader!</p>" * 3
    yield f"<!DOCTYPE html><title>t</title><body><header><a href=/>Site</a></header><nav><a href=/a>a</a></nav><main><article>{title}{body}<footer>by me</footer></article></main><div id=comments>{talk}</div>"
    yield f"<html><body><div id='page'><div class='header'><h1>Site name</h1></div><div class=\"post-content\">{title}<div>{body}</div></div><div class='sidebar widget'><h3>More</h3><p>{P}</p></div></div></body></html>"
    yield f"<body><form id=all action=x><input name=q><div class='share-story'>{title}{body}<button>Send</button></div></form><div class=footer>&copy; 2020</div>"
    yield f"<body><table><tr><td><a href=1>Home</a> <a href=2>News</a></td><td class=text>{title}{body}</td></tr></table><section><h2>12 Comments</h2>{talk}</section>"
    yield f"<BODY><DIV CLASS=cookie-notice>We use cookies, and more, on this site, for all.</DIV><SECTION ROLE=main><header>{title}</header>{body}<ASIDE>{P}</ASIDE></SECTION><FOOTER>{P}</FOOTER>"


@pytest.mark.parametrize("n", range(5))
def test_whole_article_on_every_template(spark, sf, n):
    docs = [r.text for r in common.table(spark, sf, "documents").orderBy("doc_id").limit(40).collect()]
    for text in docs:
        blocks = ["A headline, of sorts"] + [w for line in text.split("\n") if (w := " ".join(line.split()))][:30]
        if sum(map(len, blocks)) < 200:
            continue
        safe = [b.replace("&", "&amp;").replace("<", "&lt;") for b in blocks]
        assert html.extract(list(_templates(safe))[n]) == "\n\n".join(blocks)


@pytest.mark.parametrize("names", ["share-story", "main widget", "post related", "cookie", "x popup"])
def test_a_marked_wrapper_keeps_its_article(names):
    page = "<body><nav><a href=/>home</a></nav><div class='%s'>%s<p>%s</p><p>%s</p></div><footer>foot</footer>"
    assert html.extract(page % (names, "<h1>T</h1>", P, P)) == f"T\n\n{P}\n\n{P}"
    assert html.extract(page % (names, "", P, P)) == f"{P}\n\n{P}"
    inside = f"<article><h1>T</h1><p>{P}</p><div class='{names}'><p>{P}</p></div></article>"
    assert html.extract(inside) == f"T\n\n{P}"


@pytest.mark.parametrize(
    "page,text",
    [
        (f"<article><p title=it's>{P}</p><p>Don't stop, {P}</p></article>", f"{P}\n\nDon't stop, {P}"),
        (f'<article><p title="a > b">{P}</p><p title="x>{P}</p></article>', P + "\n\n" + P),
        (f"<div class=content><p>{P}</p></div><div class=sidebar><p>{P}{P}</p><p>{P}</p></div>", P),
        (f"<div><h1>T</h1><p>{P}</p></div><div id=comments><p>{P}{P}</p><p>{P}{P}</p></div>", f"T\n\n{P}"),
        (f"<article><p>x <span class=ad>Buy</span> y <span hidden>no <span>no</span></span>z</p><p>{P}</p></article>", f"x y z\n\n{P}"),
        (f"<!-->x<p>{P}</p><!-- never closed <p>no</p>", f"x\n\n{P}"),
        (f"<ul><li>a<ul><li>b</ul><li>c</ul><p>{P}<a href='cut", f"a\n\nb\n\nc\n\n{P}"),
        (f"<article><p>{P}</p></div></b></article>", P),
        ("<p>1 < 2 &amp;&nbsp;3 > 2 &#233;&bogus;", "1 < 2 & 3 > 2 é&bogus;"),
        ("<div class=ad></div><script>if (a</b) x</script>", ""),
    ],
)
def test_odd_markup(page, text):
    assert html.extract(page) == text


@pytest.mark.parametrize("piece", ['<p title="a>some text, ', "<div>x, y and so on, for a while", "<i></b></i></div>", "<li><div><li></li>", "<a href='x", "<", "<p " + " " * 50, "<!--", "<td><table></li>", "&amp", "<a>", "</p>"])
def test_time_is_linear(piece):
    page = piece * (1_000_000 // len(piece))
    began = time.time()
    html.extract(page)
    assert time.time() - began < 8  # about a second on an idle machine


def test_tables_of_pages(spark):
    page = f"<article><h1>T</h1><p>{P}</p></article>"
    rows = [(1, "u", page), (1, "u", page), (2, None, None), (None, "v", ""), (3, "w", "<div>" * 5000 + f"<p>{P}"), (4, "x", f"<p>{P} </p>" * 20_000)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").withColumns({c: F.lit("z") for c in ("text", "n_chars", "id")})
    got = html.main_text(df)
    assert got.columns == ["page_id", "url", "text", "n_chars"] and html.main_text(df.limit(0)).count() == 0
    want = [(1, "u", f"T\n\n{P}")] * 2 + [(2, None, ""), (None, "v", ""), (3, "w", P), (4, "x", "\n\n".join([P] * 20_000))]
    key = lambda r: (r[0] is None, r[0] or 0)
    assert sorted([(r.page_id, r.url, r.text) for r in got.collect()], key=key) == sorted(want, key=key)
    assert all(r.n_chars == len(r.text) for r in got.collect())
