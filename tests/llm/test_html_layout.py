"""Tables, visibility and numbers; all text against the standard library's parser; hostile pages in linear time and space."""

import re
import time
from collections import Counter
from html.parser import HTMLParser

import pytest

from chronofrag.llm import html_text
from chronofrag.llm.html_text import render
from tests.conftest import SMALL


def test_spans():
    assert render("<table><tr><td rowspan=2>A<td>B<tr><td>C</table>") == "A  B\n   C"
    assert render("<table><tr><td>a<td>b<td>c<tr><td colspan=2>wide one<td>d<tr><td>e<td>f<td>g</table>") == "a  b      c\nwide one  d\ne  f      g"
    assert render("<table><tr><td rowspan=0>all<td>1<tr><td>2<tr><td>3</table>") == "all  1\n     2\n     3"
    assert render("<table><tr><td rowspan=2>x<br>y<br>z<td>1<tr><td>2</table>") == "x  1\ny  2\nz"
    assert render("<table><tr><td rowspan=2>L<td>1<td rowspan=2>R<tr><td>2</table>") == "L  1  R\n   2"
    assert render("<table><tr><td colspan=0>a<td colspan=-3>b<td colspan='2 x'>c<td colspan=x>d<tr><td>e<td>f<td><td>g<td>h</table>") == "a  b  c  d\ne  f  g  h"


def test_long_cells_stay_short():
    long = "word " * 2000
    page = f"<table><tr><td>{long}<td>b" + "<tr><td>c<td>d" * 500 + "</table>"
    out = render(page)
    assert len(out) <= (html_text.PADDING + 1) * len(page) + html_text.SMALL and out.split() == ["word"] * 2000 + ["b"] + ["c", "d"] * 500
    assert "c  d" in out.split("\n")
    assert render("<table><tr><td>Name<td>N<tr><td>x<td>1</table>").split("\n") == ["Name  N", "x     1"]


def test_visibility_comes_back():
    assert render("<div style='visibility:hidden'>no<p style='visibility: visible'>yes</p>no<b style='visibility:visible'> too</b></div>") == "yes\n\ntoo"
    assert render("<div style='display:none'>no<p style='visibility:visible;display:block'>no</p></div>yes") == "yes"
    assert render("<details>no<summary>sum</summary>no<summary>no</summary></details><details open><summary>a</summary>b</details>") == "sum\na\nb"


def test_first_numbers():
    for start, want in (("2147483647", "2147483647. x"), ("-5", "-5. x"), (" 7th", "7. x"), ("2147483648", "1. x"), ("9" * 5000, "1. x"), ("0012", "12. x"), ("x", "1. x")):
        assert render(f"<ol start='{start}'><li>x</ol>") == want


def test_broken_tags():
    assert render('<p title="never closed>shown</p><p>and more') == "shown\n\nand more"
    assert render("<p title=it's>one</p><p title=that's>two</p>") == "one\n\ntwo"
    assert render("<a href = 'x>y' >z</a><!doctype x><?php y ?>w") == "zw"
    assert render("a < b <3 </3 > <p") == "a < b <3 </3 >"


class Reader(HTMLParser):
    """Words that the given pages show, by the standard library's own scanner."""

    UNSEEN = {"head", "script", "style", "template", "noscript", "title"}

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.skip, self.words = [], []

    def handle_starttag(self, tag, attrs):
        attrs = dict(attrs)
        hidden = tag in self.UNSEEN or "hidden" in attrs or re.search(r"display:\s*none|visibility:\s*hidden", attrs.get("style") or "")
        if tag == "img" and not self.skip and attrs.get("alt"):
            self.words.append(f" {attrs['alt']} ")
        if (self.skip or hidden) and tag not in html_text.VOID:
            self.skip.append(tag)
        if tag in html_text.BLOCK or tag == "br":
            self.words.append(" ")

    def handle_endtag(self, tag):
        if tag in self.skip:
            while self.skip.pop() != tag:
                pass
        if tag in html_text.BLOCK:
            self.words.append(" ")

    def handle_data(self, data):
        if not self.skip:
            self.words.append(data)


def words(text):
    return Counter(w for w in text.split() if not re.fullmatch(r"-|\d+\.", w))


def test_the_query_against_another_parser(spark):
    from chronofrag.llm import queries

    got = {r["page_id"]: r["text"] for r in queries.op8_html_extraction(spark, SMALL).collect()}
    pages = spark.read.parquet(f"{SMALL}/pages.parquet").collect()
    assert len(got) == len(pages)
    for page in pages:
        reader = Reader()
        reader.feed(page["html"] or "")
        reader.close()
        assert words(got[page["page_id"]]) == words("".join(reader.words)), page["page_id"]


MB = 1 << 20
HOSTILE = {
    "unclosed quotes": '<a href="x>t',
    "unclosed single quotes": "<a href='x>t<b title=\"y>",
    "deep blocks": "<div>x",
    "deep inline": "<b>x",
    "buttons in paragraphs": "<p><button><div>x",
    "stray ends": "</p></div></b>",
    "nested tables": "<table><tr><td>x",
    "large spans": "<td rowspan=65534 colspan=1000>x",
    "rows of large spans": "<tr><td rowspan=65534>x<td colspan=999>y",
    "nested lists": "<ul><li>x",
    "nested quotes": "<blockquote>x",
    "comments": "<!-- x",
    "angles": "<",
    "ampersands": "&amp;&x",
    "blanks in a tag": "<a                                                    ",
    "equals": "<a =\"=='=",
    "style blanks": "<p style='display:a                           ;  ; visibility :  x'>y",
    "drawings": "<svg><text>x",
    "raw": "<script>x",
    "textareas": "<textarea>x</textarea>",
    "options": "<select><option>x<optgroup>",
    "breaks": "x<br> ",
    "details": "<details><summary>x",
    "plain": "word ",
    "pre": "<pre>x\n  y",
    "invisible": "<p style='visibility:hidden'>x<b style=visibility:visible>y",
}


@pytest.mark.parametrize("kind", HOSTILE)
def test_hostile_pages(kind):
    bit = HOSTILE[kind]
    page = ("<table><tr>" if "span" in kind else "") + bit * (MB // len(bit))
    began = time.process_time()
    out = render(page)
    assert time.process_time() - began < 6  # seconds of one core, of which two are usual at most
    assert len(out) <= (html_text.PADDING + 1 + html_text.INDENT) * len(page) + html_text.SMALL


@pytest.mark.parametrize("blanks", ["display:a" + " " * MB + "x", "display" + " " * MB, ";" + " " * MB + ";x", "/*" * (MB // 2), "display:" + "a" * MB + " x"])
def test_hostile_styles(blanks):
    began = time.process_time()
    assert render(f'<p style="{blanks}">y') == "y"
    assert time.process_time() - began < 4
