import random
import time

import pytest

from patmine.llm import entry, html_diff

SF = "/root/testdata/sf0.001"


def brute_lcs(a, b):
    t = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
    for i, x in enumerate(a):
        for j, y in enumerate(b):
            t[i + 1][j + 1] = t[i][j] + 1 if x == y else max(t[i][j + 1], t[i + 1][j])
    return t[-1][-1]


@pytest.mark.parametrize("small", [1 << 24, 1, 20])
def test_alignment_is_a_longest_common_subsequence(monkeypatch, small):
    monkeypatch.setattr(html_diff, "SMALL", small)
    draw = random.Random(5)
    for _ in range(300):
        a = [draw.choice("abcd") for _ in range(draw.randrange(14))]
        b = [draw.choice("abcd") for _ in range(draw.randrange(14))]
        kept = [x for x, s in zip(a, html_diff.shared_lines(a, b), strict=True) if s]
        rest = iter(b)
        assert all(x in rest for x in kept) and len(kept) == brute_lcs(a, b)


def test_alignment_of_many_lines_takes_little():
    draw = random.Random(6)
    a, b = ([str(draw.randrange(3000)) for _ in range(20_000)] for _ in range(2))
    began = time.perf_counter()
    assert sum(html_diff.shared_lines(a, b)) > 500
    assert time.perf_counter() - began < 10


PAGE = """<!doctype html><html><head><title>T</title><style>p{{}}</style></head><body><header>Top</header><nav><a>x</a></nav>
<div class="cookie-notice">Accept</div><article><h1>Head &amp; shoulders</h1><p>One<b> two</b>
 three&nbsp;&#233;<p>Four<br>five<div class="ad"><p>Buy</p></div><script>var a="</p>";</script><!-- no --><ul><li>a</li><li>b</li></ul>
<section class="comments"><p>First!</p></section></article><aside>Side</aside><form>f</form><footer>&copy; {}</footer></body></html>"""


def test_markup_guides():
    text = lambda page: html_diff.main_text(html_diff.lines_of(page))
    assert text(PAGE.format(1)) == "Head & shoulders\nOne two three é\nFour five\na\nb"
    assert html_diff.lines_of("") == ([], [], [])
    assert html_diff.lines_of("plain < text")[0] == ["plain < text"]
    assert text("<article class='card'><p>teaser</p></article><div><p>The real story</p></div>") == "teaser\nThe real story"
    assert text("<main><header><h1>Title</h1></header><p class='form'>a</p><section class='related-work'>b</section><div class='related'>c</div></main>") == "Title\na\nb"
    assert text("<p title=it's>dropped text here</p><p>kept") == "dropped text here\nkept"
    assert text("<p title='a>b' x=\"c>d\">one</p><p data-x='open>two</p><p>three</p>") == "one\ntwo\nthree"
    assert text("<div class='site-footer'>x</div><ul id=main_menu><li>y</ul><div class='comment-list'>z</div><div class='form-of-life'>w</div>") == "w"
    assert text("a <3 b <> c <!-- x --> d <![CDATA[e <f>]]> g <!bogus> h") == "a <3 b <> c d e <f> g h"


@pytest.mark.parametrize("unit", ['<a "', "<a x='", "<", "<!--", "<script>", "< p>", "</", "<a =", '<a x="y>', "&amp;<p>", "<p><div class='x'", "<b hidden='"])
def test_hostile_markup_takes_linear_time(unit):
    began = time.perf_counter()
    html_diff.lines_of(unit * ((1 << 20) // len(unit)))
    html_diff.lines_of(unit * ((1 << 18) // len(unit)) + ">")
    assert time.perf_counter() - began < 4


def brute_text(rows):
    """Texts by page from all (page, url, html): neighbours by search over the sorted pages, lines by the plain recurrence."""
    def split(url):
        import re

        m = re.match(r"[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)([^?#]*)", url or "")
        return (m[1].lower(), m[2]) if m else ("", re.match("[^?#]*", url or "")[0])

    def aligned(a, b):
        t = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
        for i, x in enumerate(a):
            for j, y in enumerate(b):
                t[i + 1][j + 1] = t[i][j] + 1 if x == y else max(t[i][j + 1], t[i + 1][j])
        return t[-1][-1]

    return split, aligned


def template_pages(n, host="h.example.org"):
    page = "<html><body><div>Site name</div><div>{}</div><div>{}</div><div>All pages say this</div></body></html>"
    return [(i, f"http://{host}/a/{i:03d}?q={i % 3}", page.format(f"own text {i}", f"more of {i * 7}")) for i in range(n)]


@pytest.mark.parametrize("parts", [1, 4, 16, 60])
def test_neighbours_tell_template_from_text_whatever_the_parts(spark, parts):
    rows = template_pages(60)
    rows += [(1000 + i, "http://h.example.org/a/030", rows[30][2]) for i in range(50)]  # copies of one page under one url
    rows += [(500, "http://lone.example.org/x", template_pages(1)[0][2]), (501, None, None), (502, "http://h.example.org/a/000", ""), (None, "http://lone2.example.org/x", "")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").selectExpr("*", "1 as n_chars", "'old' as TEXT")
    got = {(r["page_id"], r["url"]): r for r in html_diff.extract_main_text(pages.repartition(3), parts=parts).collect()}
    assert len(got) == len(rows) and all(r["n_chars"] == len(r["text"]) for r in got.values())
    for i, url, _ in rows[:60]:
        assert got[i, url]["text"] == f"own text {i}\nmore of {i * 7}"
    assert all(got[1000 + i, "http://h.example.org/a/030"]["text"] == "own text 30\nmore of 210" for i in range(50))
    assert got[500, "http://lone.example.org/x"]["text"] == "Site name\nown text 0\nmore of 0\nAll pages say this"
    assert got[501, None]["text"] == "" and got[None, "http://lone2.example.org/x"]["text"] == ""
    assert html_diff.extract_main_text(pages.limit(0), parts=parts).count() == 0


def test_copies_are_no_template():
    page = html_diff.lines_of("<div>menu</div><div>a</div><div>b</div><div>c</div>")
    near = html_diff.lines_of("<div>menu</div><div>a</div><div>b</div><div>d</div>")
    other = html_diff.lines_of("<div>menu</div><div>x</div>")
    assert html_diff.main_text(page, near) == "menu\na\nb\nc"
    assert html_diff.main_text(page, near, other) == html_diff.main_text(page, other) == "a\nb\nc"


def without_landmarks(page):
    """A page of the table whose markup says nothing: its nav, advert, article and footer as plain blocks."""
    import re

    page = re.sub(r"<(/?)(?:article|nav|footer)>", r"<\1div>", page)
    return page.replace('<div class="ad">', "<div>").replace("<body>", "<body><div>Welcome to this site</div>").replace("</body>", "<div>Terms of use</div></body>")


def test_differencing_against_brute_force_on_pages_of_the_table(spark):
    """Pages without landmarks: neighbours by search in the whole sorted table, common lines by the plain recurrence. The
    lines taken out are exactly those that a longest common subsequence with the right neighbour holds."""
    split, length = brute_text(None)
    rows = [(r["page_id"], r["url"], without_landmarks(r["html"])) for r in spark.read.parquet(f"{SF}/pages.parquet").collect()]
    rows = [(i, "http://one.example.org" + split(u)[1], h) if i % 2 else (i, u, h) for i, u, h in rows]
    got = {r["page_id"]: r["text"] for r in html_diff.extract_main_text(spark.createDataFrame(rows, "page_id long, url string, html string"), parts=7).collect()}
    assert got == {r["page_id"]: r["text"] for r in html_diff.extract_main_text(spark.createDataFrame(rows, "page_id long, url string, html string"), parts=1).collect()}
    key = {r["u"] + r["h"]: r["k"] for r in spark.createDataFrame([(u, h) for _, u, h in rows], "u string, h string").selectExpr("u", "h", "concat(lpad(hex(xxhash64(h)), 16, '0'), lpad(hex(xxhash64(h, 1)), 16, '0')) as k").collect()}
    order = sorted({(*split(u), key[u + h], h) for _, u, h in rows})
    spot = {x: i for i, x in enumerate(order)}
    deleted = 0
    for i, u, h in rows:
        at = spot[(*split(u), key[u + h], h)]
        near = [order[j] for j in (at - 1, at + 1) if 0 <= j < len(order) and order[j][0] == order[at][0]]
        prefix = lambda x: next((n for n, (p, q) in enumerate(zip(x[1], order[at][1], strict=False)) if p != q), min(len(x[1]), len(order[at][1])))  # noqa: B023, E731
        near.sort(key=lambda x: -prefix(x))
        lines = html_diff.lines_of(h)[0]
        common = next((c for x in near if 2 * (c := length(lines, html_diff.lines_of(x[3])[0])) <= len(lines)), 0)
        kept = got[i].split("\n") if got[i] else []
        rest = iter(lines)
        assert all(x in rest for x in kept) and len(kept) == len(lines) - common
        deleted += common
    assert deleted > len(rows)


@pytest.mark.parametrize("sf", [SF, "/root/testdata/sf0.01"])
def test_every_page_gives_its_article(spark, sf):
    import html
    import re

    got = entry.op1_url_diff(spark, sf).collect()
    pages = {r["page_id"]: r["html"] for r in spark.read.parquet(f"{sf}/pages.parquet").collect()}
    assert len(got) == len(pages)
    for r in got:
        article = re.search("<article>(.*?)</article>", pages[r["page_id"]], re.S)[1]
        blocks = [" ".join(html.unescape(re.sub("</?b>|<br>", "", x)).split()) for x in re.split("</?(?:h1|p)>", article)]
        assert r["text"] == "\n".join(x for x in blocks if x)
