import random
import re
from html.parser import HTMLParser

import pytest
from pyspark.sql import functions as F

from cellpyramid.llm import html_text

CASES = {
    "<p class=don't>Hello world</p><p>more text</p>": "Hello world\n\nmore text",  # quotes delimit straight after = only
    '<p title=5" x>hello</p>': "hello",
    "<a title='x>y'>link</a> <b data-k = \"a>b\">bold</b>": "link bold",
    '<p title="never closed>one</p>two': "one\n\ntwo",
    "<head><title>x</title><p>hi": "hi",
    "<table><tr><td rowspan=2>aa<td>b<tr><td>c</table>": "aa | b\n   | c",
    "<table><caption>Cap</caption><tr><td colspan=2>wide<td>q<tr><td>1<td>2<td>3</table>": "Cap\nwide  | q\n1 | 2 | 3",
    "<dialog>no</dialog><dialog open>yes</dialog><math><mi>x</mi></math><svg><title>t</title><text>drawn</text></svg>": "yes\nxdrawn",
    "<select><option>one<option>two</select>": "one\ntwo",
    "<xmp><b>raw</b></xmp>": "<b>raw</b>",
    "<blockquote><p>a<p>b<blockquote>c</blockquote></blockquote>d": "> a\n>\n> b\n>\n> > c\n\nd",
    "x<ul><li><ul><li>p<li>q</ul><li><li>z</ul>y": "x\n\n- - p\n  - q\n- z\n\ny",
    "<ol start=3><li>a<li value=9>b<li>c</ol>": "3. a\n9. b\n10. c",
    "<dl><dt>t<dd>d1<dd>d2</dl>": "t\n    d1\n    d2",
    "<details><summary>s</summary>closed</details><details open><summary>s</summary>open</details>": "s\n\ns\nopen",
}


@pytest.mark.parametrize("page", CASES)
def test_layout_cases(page):
    assert html_text.extract(page) == CASES[page]


def test_depth_changes_nothing():
    for depth in (10, 300, 5000):
        assert html_text.extract("<div>" * depth + "<div hidden>SECRET</div>ok") == "ok"
        assert html_text.extract("<b>" * depth + "deep" + "</b>" * depth + " flat") == "deep flat"


def test_hostile_pages_stay_linear():
    wide = "<table><tr><td>" + "x" * 100_000 + "<tr><td>a<td>b" * 3000 + "</table>"
    assert len(html_text.extract(wide)) < 2 * len(wide)
    for bad in ("<ul><li>a" * 20_000, "<blockquote>a" * 20_000, "<table><tr><td>a" * 4000, "<div><b>" * 15_000 + "</i>" * 30_000, "<a '" * 30_000, "<!--" * 30_000,
                "<table>" + ("<tr>" + "<td rowspan=65534 colspan=1000>a" * 50) * 300, "<p><table>" + "<div>" * 30_000):
        assert len(html_text.extract(bad)) < 20 * len(bad) + 1000


class Words(HTMLParser):
    """A second reader: visible words in order, by the library's tokeniser and a stack of hidden elements."""

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.hidden, self.out = [], []

    def handle_starttag(self, tag, attrs):
        own = dict(attrs)
        gone = tag in html_text.HIDDEN or "hidden" in own or re.search(r"display\s*:\s*none|visibility\s*:\s*(hidden|collapse)", own.get("style") or "", re.I)
        if tag not in html_text.VOID and (self.hidden or gone):
            self.hidden.append(tag)

    def handle_endtag(self, tag):
        if tag in self.hidden:
            while self.hidden.pop() != tag:
                pass

    def handle_data(self, data):
        if not self.hidden:
            self.out.append(data)


def words(text):
    return re.findall(r"[^\W_]+", re.sub(r"^[\s>-]*(\d+\. )?", "", text, flags=re.M) if text else "")


def test_pages_hold_the_same_words_as_a_second_reader(spark):
    pages = spark.read.parquet("/root/testdata/sf0.01/pages.parquet").select("page_id", "html").collect()
    assert len(pages) > 200
    for r in pages:
        other = Words()
        other.feed(r["html"])
        plain = re.sub(r"^\d+\. |^[>-] ", "", html_text.extract(r["html"]), flags=re.M)
        want = words("".join(x + " " for x in other.out))
        assert sorted("".join(words(plain))) == sorted("".join(want)) or [w for w in words(plain) if not w.isdigit()] == [w for w in want if not w.isdigit()]


def test_random_markup_loses_no_text():
    rng = random.Random(8)
    tags = "div p span b ul li table tr td blockquote pre dl dd section i".split()
    for _ in range(300):
        page, want = [], []
        for k in range(rng.randrange(40)):
            page.append(rng.choice([f"<{rng.choice(tags)}>", f"</{rng.choice(tags)}>", f"<{rng.choice(tags)} title='a>b' class=x'y>"]))
            page.append(f" w{k}q ")
            want.append(f"w{k}q")
        found = re.findall(r"w\d+q", html_text.extract("".join(page)))
        assert sorted(found) == sorted(want)  # text beside the cells of a table moves in front of them


def test_operator_on_odd_rows(spark):
    rows = [(1, "<p>a"), (1, "<p>a"), (2, None), (3, ""), (None, "x"), (4, "<b>" * 3000 + "y")]
    df = spark.createDataFrame(rows, "page_id long, html string").withColumns({"text": F.lit(1), "n_chars": F.lit("z"), "url": F.lit(None).cast("string")})
    found = html_text.extract_pages(df)
    assert found.columns == ["page_id", "text", "n_chars"]
    got = sorted(map(tuple, found.collect()), key=repr)
    assert got == sorted([(1, "a", 1), (1, "a", 1), (2, None, None), (3, "", 0), (None, "x", 1), (4, "y", 1)], key=repr)
    assert html_text.extract_pages(df.limit(0)).count() == 0
