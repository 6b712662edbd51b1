import time
from html.parser import HTMLParser

import pytest

from laxfield.llm.html_text import blocks, extract, main_text

LONG = "The quick house of the town is in the hands of a man that was there for the day, and it is on this road that they were at work with him. " * 2


@pytest.mark.parametrize(
    "page, text",
    [
        (None, ""),
        ("", ""),
        ("<p>short", ""),
        (f"<div><p>{LONG}</div>", LONG.strip()),
        (f"<nav><ul><li><a href=x>Home</a></ul></nav><article><h1>Title &amp; so</h1><p><b>One\n two&nbsp;three<br><p>four</article><footer>&copy; x</footer>", "Title & so\nOne two three\nfour"),
        (f"<article><p>a</p><div class='ad'>buy {LONG}</div><p>b</p><aside>{LONG}</aside><form>{LONG}</form></article><section id=comments>{LONG}</section>", "a\nb"),
        (f"<header><h1>Site</h1>{LONG}</header><main><header><h2>Head</h2></header>x</main><div role=banner>{LONG}</div><div class=cookie-notice>{LONG}</div>", "Head\nx"),
        (f"<script>var t='</p>';</script><style>p{{}}</style><!-- <p>{LONG} --><p>{LONG}", LONG.strip()),
        (f"<ul><li><a href=a>{LONG}</a></ul><p>{LONG}</p>", LONG.strip()),
        (f"<p>{LONG}</p><p>Next one.</p><p>{LONG}</p>", f"{LONG.strip()}\nNext one.\n{LONG.strip()}"),
        ("<article>3 < 4 & 5 &lt;b&gt; &#233;&#x263a;</article>", "3 < 4 & 5 <b> é☺"),
        ("<article><p>a <a href='x\">y</a> b</article>", "a y b"),
        ("<ARTICLE><P>a</P><script>unclosed <p>b", "a"),
        ("<article>one<br><br>two<br/>three<img src=a>x<span>y</span>z</article>", "one\ntwo threexyz"),
    ],
)
def test_pages(page, text):
    assert main_text(page) == text


def test_query(spark, sf):
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    got = extract(pages.selectExpr("*", "1 as text")).collect()
    assert len(got) == pages.count()
    for r in got:
        assert r.n_chars == len(r.text) > 0
    odd = spark.createDataFrame([(None, None, None), (1, "u", "<article>x"), (1, "u", "<article>x")], "page_id long, url string, html string")
    assert sorted((r.text, r.n_chars) for r in extract(odd).collect()) == [("", 0), ("x", 1), ("x", 1)]
    assert extract(odd.limit(0)).count() == 0


def test_deep_and_long_pages():
    assert main_text("<div>" * 5000 + "<article>" + "word " * 200_000 + "</article>") == ("word " * 200_000).strip()
    assert main_text("<p>" + "<" * 10_000) == "" and main_text("<a href=\"" * 3000) == ""
    assert len(blocks("<p>x" * 1000)) == 1000


CYRILLIC = "Человек и собака пошли в дом старой женщины, и день ещё не начался. " * 5


@pytest.mark.parametrize(
    "page, text",
    [
        (f"<body class='single-post has-sidebar'><article class='post has-comments'><p>{LONG}</article>", LONG.strip()),
        (f"<div class='post-body with-sidebar'><p>{LONG}</div>", LONG.strip()),
        ("<article><p>one two <span class='comment'>three</span> four</article>", "one two three four"),
        (f"<p>{LONG} © 2020 {LONG}</p><div>© 2020 the house of the town is in the hands of a man that was there for the day</div>", f"{LONG} © 2020 {LONG}".strip().replace("  ", " ")),
        (f"<nav>Меню</nav><p>{CYRILLIC}</p><ul><li><a href=x>{CYRILLIC}</a></ul>", CYRILLIC.strip()),
        (f"<a href=x><div>{LONG}</div></a><p>{LONG}</p>", LONG.strip()),
        (f"<p><a href=x>unclosed</p><p>{LONG}</p>", LONG.strip()),
        (f"<p>{LONG}</p><div class='site-footer'>{LONG}</div><div class='comment-list'>{LONG}</div>", LONG.strip()),
    ],
)
def test_names_links_and_languages(page, text):
    assert main_text(page) == text


class Reference(HTMLParser):
    """The blocks of the article, without the advert, by the standard library's parser."""

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.inside, self.skip, self.blocks, self.breaks = False, 0, [""], 0

    def handle_starttag(self, tag, attrs):
        self.inside |= tag == "article"
        self.skip += tag == "div" and ("class", "ad") in attrs or tag in ("script", "style")
        self.breaks = self.breaks + 1 if tag == "br" else 0
        if tag in ("p", "h1", "ul", "li", "div", "article") or self.breaks > 1:
            self.blocks.append("")
        else:
            self.blocks[-1] += " " * (tag == "br")

    def handle_endtag(self, tag):
        self.inside &= tag != "article"
        self.skip -= bool(self.skip) and tag in ("div", "script", "style")
        if tag in ("p", "h1", "ul", "li", "div", "article"):
            self.blocks.append("")

    def handle_data(self, data):
        self.breaks *= data.isspace()
        if self.inside and not self.skip:
            self.blocks[-1] += data


def test_every_page_against_a_parser(spark):
    pages = spark.read.parquet("/root/testdata/sf0.01/pages.parquet")
    got = {r.page_id: r.text for r in extract(pages).collect()}
    for r in pages.collect():
        ref = Reference()
        ref.feed(r.html)
        assert got[r.page_id] == "\n".join(filter(None, (" ".join(b.split()) for b in ref.blocks)))


@pytest.mark.parametrize("piece", ["<svg>x", "<button>", "<select><p>", '<a "', "<title>", "<div class='a", "<!--", "</p", "&amp;<"])
def test_a_megabyte_of_broken_tags_takes_little(piece):
    began = time.process_time()
    main_text(piece * (1_000_000 // len(piece)))
    assert time.process_time() - began < 5
