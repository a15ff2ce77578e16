"""HTML extraction: hard pages, visibility, spans, and every page against a second renderer."""

import re
import time
from html.parser import HTMLParser

import pytest

from ngraph.llm import html_text

PAGES = [
    ("<p title=it's>after", "after"), ('<p title="unclosed>after', "after"), ("a<b title='x", "a"), ("x</ p>y", "xy"), ("a<!-->b", "ab"), ("a<![CDATA[b<c]]>d", "ab<cd"),
    ("<div style='visibility:hidden'>a<span style='visibility:visible'>b</span></div>", "b"), ("<p style='display:none'>a<b style='visibility:visible'>b</b></p>c", "c"),
    ("<svg><text>label</text><desc>no</desc></svg>z", "label z"), ("<math><mi>x</mi></math>", "x"), ("<svg><path/></svg>seen", "seen"),
    ("<style>.x{display:none} p.y{visibility:hidden} #k{display:none}</style><p class=x>no<p class='y'>no<b id=k>no</b><p>yes", "yes"),
    ("<style>p{display:none} p.on{display:block}</style><p>no<p class=on>yes", "yes"), ("<style>@media print{p{display:none}} /* p{display:none} */</style><p>yes", "yes"),
    ("<style media=print>p{display:none}</style><p>yes", "yes"), ("<style>p{display:none!important}</style><p style='display:block'>no</p>yes", "yes"),
    ("<table><tr><td rowspan=2>a<td>b<tr><td>c</table>", "a | b\n  | c"), ("<table><tr><td>a<td rowspan=2>b<td>c<tr><td>d<td>e</table>", "a | b | c\nd |   | e"),
    ("<table><tr><td>a<td colspan=" + "9" * 5000 + ">b</table>", "a | b"), ("<table><tr><th colspan=150>h<th>i<tr><td>a<td>b</table>", "h |   | i\na | b"),
    ("&#" + "1" * 5000 + "; &#0000000065; &#x110000; &#x;", "\ufffd A \ufffd &#x;"), ("<select><option>a<select><option>b", "a\nb"), ("<p hidden/>no<p>yes", "yes"),
]


@pytest.mark.parametrize(("source", "text"), PAGES)
def test_hard_pages(source, text):
    assert html_text.render(source) == text


@pytest.mark.parametrize("unit", ['<a href="', "<div>", "<ul><li>x", "<table><tr><td>x", "<dl><dd>y", "<", "<!--", "<![CDATA[", "<script>", "<p>a", "&#9", "<a b=c ", "</p", "<select><option>", "<b title='x>", "</td></p>", "<style>.a{display:none}</style><p class=a>", "<tr><td colspan=900 rowspan=70>b"])
def test_a_megabyte_takes_seconds(unit):
    start = time.time()
    html_text.render(unit * (1_000_000 // len(unit)))
    assert time.time() - start < 20


def test_depth_hides_and_shows_alike():
    for n in (10, 149, 151, 5000):
        assert html_text.render("<div>" * n + "x<span hidden>y<b>z</b></span>" + "</div>" * n) == "x"
        assert html_text.render("<div style='visibility:hidden'>" + "<i>" * n + "y<b style='visibility:visible'>z") == "z"


def test_nulls_repeats_and_clashing_names(spark):
    pages = spark.createDataFrame([(1, None, "t"), (2, "<p>x", "t"), (2, "<p>x", "t")], "page_id long, html string, text string")
    assert [r["body"] for r in html_text.extracted(pages, "body").orderBy("page_id").collect()] == ["", "x", "x"]
    assert html_text.extracted(pages).columns == ["page_id", "html", "text", "_text"]
    assert html_text.extracted(pages.limit(0)).count() == 0


class Second(HTMLParser):
    """Words of what is outside hidden elements, by the standard library's parser and a stack of open tags."""

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.open, self.words = [], []

    def handle_starttag(self, tag, attributes):
        values = dict(attributes)
        off = tag in html_text._HIDDEN or "hidden" in values or re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", values.get("style") or "")
        if tag not in html_text._VOID:
            self.open.append((tag, bool(off) or (bool(self.open) and self.open[-1][1])))

    def handle_endtag(self, tag):
        if any(t == tag for t, _ in self.open):
            while self.open.pop()[0] != tag:
                pass

    def handle_data(self, data):
        if not (self.open and self.open[-1][1]):
            self.words += re.findall(r"\w+", data)


def test_every_page_has_the_words_of_a_second_renderer(spark, data):
    different = 0
    pages = [r["html"] for r in spark.read.parquet(f"{data}/pages.parquet").collect()]
    for page in pages:
        second = Second()
        second.feed(page or "")
        second.close()
        lines = [re.sub(r"^\s*\d+\.(\s|$)", "", line) for line in html_text.render(page).split("\n")]
        different += sorted(re.findall(r"\w+", " ".join(lines))) != sorted(second.words)
    assert different == 0 and len(pages) >= 50
