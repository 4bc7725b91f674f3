"""Wrapper induction: hand-written pages, the given pages against an independent reading, deep and odd markup."""

import html
import random
import re
from html.parser import HTMLParser

from annlake.llm import html_extract as he

PAGE = "<html><head><title>t</title><script>var a='<p>x</p>';</script></head><body><nav><a>menu</a></nav>{}<footer>f</footer></body></html>"


def pages(spark, rows):
    return spark.createDataFrame(rows, "page_id long, url string, html string")


def texts(df):
    return {r["page_id"]: r["text"] for r in he.extract(df).collect()}


class Reading(HTMLParser):
    """Texts of the article element's blocks, by the standard library's parser."""

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.depth, self.parts = 0, [""]

    def handle_starttag(self, tag, attrs):
        self.depth += tag == "article"
        if tag not in ("b", "i", "a", "em", "br"):
            self.parts.append("")
        if tag == "br":
            self.parts[-1] += "\n"

    def handle_endtag(self, tag):
        if tag not in ("b", "i", "a", "em"):
            self.parts.append("")
        self.depth -= tag == "article"

    def handle_data(self, data):
        if self.depth:
            self.parts[-1] += data


def test_given_pages_against_another_parser(spark, sf):
    df = spark.read.parquet(f"{sf}/../sf0.1/pages.parquet")
    out = {r["page_id"]: r for r in he.extract(df).collect()}
    wrong = 0
    for r in df.collect():
        reader = Reading()
        reader.feed(r["html"] or "")
        reader.close()
        want = " ".join(x for x in (" ".join(p.split()) for p in reader.parts) if x)
        wrong += out[r["page_id"]]["text"] != want
    assert len(out) == df.count() and wrong == 0
    by_wrapper, by_name = (sum(r[c] for r in out.values()) for c in ("n_template", "n_named"))
    assert by_wrapper > 2 * by_name  # names decide on hosts of few pages only


def test_wrapper_without_names(spark):
    """Menus that rotate, a notice that never changes, headings that some pages share, without telling names."""
    rng = random.Random(1)
    menus = [f"<div><ul>{''.join(f'<li>{m}-{i}</li>' for i in range(4))}</ul></div>" for m in "abcde"]
    rows = []
    for i in range(40):
        head = "Same heading" if i % 5 == 0 else f"Heading {i}"
        extra = "<ul><li>point</li></ul>" if i % 7 == 0 else ""
        rows.append((i, f"http://h/{i}", f"<body>{rng.choice(menus)}<div>We use something</div><section><h1>{head}</h1><p>Text {i} of the page</p>{extra}<p>more {i}</p></section></body>"))
    got = texts(pages(spark, rows))
    for i in range(40):
        head = "Same heading" if i % 5 == 0 else f"Heading {i}"
        assert got[i] == f"{head} Text {i} of the page" + (" point" if i % 7 == 0 else "") + f" more {i}"


def test_copies_are_no_template(spark):
    body = "<body><div class='x'>menu {m}</div><section><h1>The same article</h1><p>{t}</p><blockquote>cited</blockquote></section></body>"
    rows = [(i, f"http://h/{i}", body.format(m=i % 4, t="copied text of some length")) for i in range(30)]
    rows += [(100 + i, f"http://h/o{i}", f"<body><div class='x'>menu {i % 4}</div><section><h1>Other {i}</h1><p>own text number {i}</p></section></body>") for i in range(10)]
    got = texts(pages(spark, rows * 2))
    assert all(got[i] == "The same article copied text of some length cited" for i in range(30))
    assert all(got[100 + i] == f"Other {i} own text number {i}" for i in range(10))


def test_names_where_pages_are_few(spark):
    art = PAGE.format("<article><header><h1>Head &amp; line</h1></header><p>One <b>two</b>&nbsp;three<p>four<div class='ad'>buy</div><form>q</form><section id='comments'><p>reader</p></section></article><aside>side</aside>")
    rows = [(1, "http://a/1", art), (2, None, None), (3, "x", "plain text"), (4, "http://b/1", PAGE.format("<div class='cookie-notice'>c</div><div><p>cut off &am")), (5, "http://b/2", ""), (6, "http://b/3", "<p>a<br>b</p></p></div>c")]
    rows += [(10 + i, f"http://c/{i}", PAGE.format(f"<div class='top'>Always here</div><div class='body'><p>Text {i}</p><p>more {i * i}</p></div>")) for i in range(5)]
    got = texts(pages(spark, rows))
    assert got[1] == "Head & line One two three four" and got[2] == "" and got[3] == "plain text" and got[4] == "cut off &am" and got[5] == "" and got[6] == "a b c"
    assert [got[10 + i] for i in range(5)] == [f"Text {i} more {i * i}" for i in range(5)]


def test_comments_vary_but_go(spark):
    rows = [(i, f"http://h/{i}", PAGE.format(f"<article><p>Long enough text of page {i}</p></article><div id='comments'><p>reader {i}</p></div>")) for i in range(12)]
    assert texts(pages(spark, rows)) == {i: f"Long enough text of page {i}" for i in range(12)}


def test_alignment():
    form = lambda x: he.form_of(he.fold(parsed)) if (parsed := he.parse(x)) else ""
    one, two = form("<div><ul><li>1<li>2</ul><table></table><p>x</div>"), form("<div><ul><li>1</ul><p>x<p>y</div>")
    assert he.align(one, two) == {0: 0, 1: 1, 2: 2, 3: 3, 5: 4}
    assert he.align("a", "b") == {}
    # The heaviest map, not the first.
    assert he.align("r\na\nx\n)\n)\na\nx\n)\ny", "r\na\nx\n)\ny")[3] == 1


def test_nested_and_odd_markup(spark):
    deep = "<div>" * 100_000 + "deep" + "</div>" * 50_000 + "</p>" * 50_000
    wide = "<body>" + "".join(f"<section><h2>h{i}</h2><p>p{i}</p></section><hr><div>d{i}</div>" for i in range(3000)) + "</body>"
    rows = [(1, "http://d/1", deep), (2, "http://d/2", wide), (3, "http://d/3", "<" * 1000), (4, "http://d/4", "<p " * 1000 + ">"), (5, "http://d/5", "&lt;b&gt; &#x41; &bogus;"), (None, "http://d/6", "<p>x")] * 2
    out = he.extract(pages(spark, rows)).collect()
    got = {r["page_id"]: r["text"] for r in out}
    assert len(out) == 12 and got[1] == "deep" and got[2].startswith("h0 p0 d0 h1") and got[5] == "<b> A &bogus;" and got[None] == "x"
    assert html.unescape("&amp;") == "&" and re.match("h0", got[2])
    empty = spark.createDataFrame([], "page_id long, url string, html string, text string, host int")
    assert he.extract(empty).count() == 0
