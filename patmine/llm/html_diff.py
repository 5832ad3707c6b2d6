"""Main text of web pages by comparing each page with the pages of the nearest URLs on the same host.

Pages stand in order of (host, path, html). A page's visible lines (blocks of text) are aligned with the nearest different
page's by a longest common subsequence, and lines that both share are deleted as the site's template. A neighbour that
shares most of a page's lines is a copy, and tells as little as one without lines; then the neighbour on the other side is
taken, or none. The markup bounds the deletion: lines of containers that it names as navigation, advert, notice, form or comment always go,
and lines inside an ``article`` or ``main`` element always stay, since different articles share passages of real text.

The order is cut into parts at keys of a sample. A part holds its own pages and a copy of the last page before and the
first one after them, so every page meets its true neighbours however many parts there are. Pages that are equal in host,
path and html have one text; a key that many of them share is a part of its own, which several tasks hold.
"""

from __future__ import annotations

import html
import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import fresh, spread

_NAME = re.compile(r"</?([A-Za-z][^\s/>]*)")
_STOP = re.compile(r">|=\s*(?=[\"'])")
_NAMES = re.compile(r"""(?:class|id|role|aria-label)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""", re.I)
_HIDDEN = re.compile(r"""(?:^|\s)hidden(?:\s|=|/|$)|aria-hidden\s*=\s*["']?true|display\s*:\s*none""", re.I)
_MAIN = re.compile(r"""role\s*=\s*["']?main\b""", re.I)

#: Elements whose content is not text of the page, and elements that are never part of an article: fixed values.
RAW = {"script", "style", "textarea", "title", "noscript", "template", "iframe", "xmp", "noembed", "noframes"}
OUTSIDE = {"nav", "header", "footer", "aside", "form", "button", "select", "menu", "dialog", "svg", "canvas", "object", "head", "audio", "video", "datalist"}
BLOCKS = {"address", "article", "blockquote", "body", "caption", "center", "dd", "details", "dir", "div", "dl", "dt", "fieldset", "figcaption", "figure", "h1", "h2", "h3", "h4", "h5", "h6", "hgroup", "hr", "html", "legend", "li", "main", "ol", "optgroup", "option", "p", "pre", "section", "summary", "table", "tbody", "td", "tfoot", "th", "thead", "tr", "ul"} | OUTSIDE
VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "param", "source", "track", "wbr"}
LANDMARKS = {"article", "main"}
#: Elements that hold others; only these can be named as outside by a word that also means something in an article.
CONTAINERS = {"div", "section", "ul", "ol", "dl", "table", "span", "details", "fieldset", "figure", "center"}
#: Words that, as a class, id, role or label or as its head, name what isn't part of an article, and words that do so on containers.
ROLES = {"ad", "ads", "advert", "adverts", "advertisement", "advertising", "sponsor", "sponsored", "nav", "navbar", "navigation", "breadcrumb", "breadcrumbs", "masthead", "contentinfo", "cookie", "cookies", "consent", "gdpr", "popup", "modal", "overlay", "newsletter", "subscribe", "signup", "comments", "disqus", "pagination", "pager", "skip-link"}
DOUBTFUL = {"promo", "promotion", "menu", "header", "footer", "sidebar", "aside", "complementary", "notice", "alert", "banner", "login", "search", "form", "comment", "reply", "replies", "respond", "share", "sharing", "social", "related", "recommended", "widget", "toolbar"}
#: What may stand before and after such a word: site-footer, comment-list.
BEFORE = {"site", "page", "main", "global", "top", "bottom", "left", "right", "primary", "secondary", "sticky", "user", "post", "article", "header", "footer", "side", "web", "cookie", "google", "text", "display"}
AFTER = {"wrapper", "wrap", "container", "box", "block", "bar", "list", "section", "area", "slot", "unit", "notice", "banner", "menu", "links", "link", "nav", "item", "items", "form", "panel", "widget", "buttons", "posts", "articles", "message", "popup", "modal", "thread", "top", "bottom", "left", "right", "inner", "outer", "content", "text", "policy"}

#: Sampled keys for each part: how even the parts are.
PER_PART = 64
#: Line pairs up to which an alignment keeps all its rows.
SMALL = 1 << 24


def _names_outside(tag: str, token: str) -> bool:
    words = ROLES | DOUBTFUL if tag in CONTAINERS else ROLES
    if token in words:
        return True
    parts = token.replace("_", "-").split("-")
    while len(parts) > 1 and parts[0] in BEFORE:
        parts = parts[1:]
    return parts[0] in words and all(p in AFTER or p in words or p.isdigit() for p in parts[1:])


def _is_outside(tag: str, attributes: str, in_landmark: bool) -> bool:
    if tag in OUTSIDE:
        return not (in_landmark and tag == "header")  # an article's own header holds its title
    if not attributes or tag in LANDMARKS or tag in ("html", "body"):
        return False
    if _HIDDEN.search(attributes):
        return True
    return any(_names_outside(tag, w) for m in _NAMES.finditer(attributes) for w in (m[1] or m[2] or m[3] or "").lower().split())


def _pieces(page: str) -> Iterator[tuple[str | None, bool, str]]:
    """(tag, whether it ends, attributes), or (None, False, text), in time linear in the page. A mark of less that
    begins no tag is text, and so is what follows the last end of a tag."""
    at, size, last = 0, len(page), page.rfind(">")
    quotes = {q: page.rfind(q) for q in "\"'"}
    while at < size:
        lt = page.find("<", at)
        if lt < 0 or lt > last:
            yield None, False, page[at:]
            return
        name = _NAME.match(page, lt)
        if not name and page[lt + 1 : lt + 2] not in ("!", "?", "/"):
            yield None, False, page[at : lt + 1]
            at = lt + 1
            continue
        if lt > at:
            yield None, False, page[at:lt]
        if name:
            found = _STOP.search(page, name.end())
            while found and found[0] != ">":
                quote = page[found.end()]
                end = page.find(quote, found.end() + 1) if found.end() < quotes[quote] else found.end()
                found = _STOP.search(page, end + 1)
            end = found.start() if found else page.find(">", name.end())
            at = end + 1
            ends, tag = page[lt + 1] == "/", name[1].lower()
            yield tag, ends, page[name.end() : end]
            if tag in RAW and not ends:
                close = re.compile(rf"</{re.escape(tag)}\b[^>]*>", re.I).search(page, at)
                at = close.end() if close else size
        elif page.startswith("<!--", lt):
            end = page.find("-->", lt + 4)
            at = end + 3 if end >= 0 else size
        elif page.startswith("<![CDATA[", lt):
            end = page.find("]]>", lt)
            yield None, False, html.escape(page[lt + 9 : end if end >= 0 else size])
            at = end + 3 if end >= 0 else size
        else:
            at = page.find(">", lt) + 1


def lines_of(page: str) -> tuple[list[str], list[bool], list[bool]]:
    """Visible blocks in page order; for each, whether a landmark holds it, and whether its container is named as no
    part of an article. White space in a block is one space, character references are decoded."""
    lines, inside, outside = [], [], []
    piece: list[str] = []
    landmarks, skip, depth = [], "", 0

    def close():
        if piece:
            text = " ".join(html.unescape("".join(piece)).split())
            piece.clear()
            if text:
                lines.append(text)
                inside.append(bool(landmarks))
                outside.append(bool(skip))

    for tag, ends, rest in _pieces(page):
        if tag is None:
            piece.append(rest)
            continue
        if tag in RAW:
            if tag == "title":
                close()
            continue
        if tag == "br":
            piece.append(" ")
            continue
        if tag in BLOCKS:
            close()
        if ends:
            if skip and tag == skip:
                depth -= 1
                if depth == 0:
                    close()
                    skip = ""
            if tag in landmarks:
                while landmarks.pop() != tag:
                    pass
                if not landmarks and skip and skip not in OUTSIDE:
                    skip, depth = "", 0  # an unclosed container ends with its landmark
            continue
        if tag in VOID or rest.endswith("/") and tag not in BLOCKS:
            continue
        if skip:
            if skip == "p" and tag in BLOCKS:  # a paragraph ends where a block begins
                skip, depth = "", 0
            elif tag == skip:
                depth += 1
        if not skip and _is_outside(tag, rest, bool(landmarks)):
            close()
            skip, depth = tag, 1
        elif not skip and (tag in LANDMARKS or "main" in rest and _MAIN.search(rest)):
            landmarks.append(tag)
    close()
    return lines, inside, outside


def _row_of(a: list[str], b: list[str], rows: list[int] | None = None) -> int:
    """The last row of the alignment's table: a bit for each line of b, 0 where the common length grows. All rows if wanted."""
    places: dict[str, int] = {}
    for j, line in enumerate(b):
        places[line] = places.get(line, 0) | 1 << j
    full = (1 << len(b)) - 1
    row = full
    for line in a:
        u = row & places.get(line, 0)
        row = (row + u | row - u) & full
        if rows is not None:
            rows.append(row)
    return row


def _lengths(row: int, n: int) -> np.ndarray:
    """Common lengths with the first 0, 1, ..., n lines of b."""
    bits = np.unpackbits(np.frombuffer(row.to_bytes(n // 8 + 1, "little"), np.uint8), bitorder="little")[:n]
    return np.concatenate([[0], np.cumsum(1 - bits.astype(np.int64))])


def shared_lines(a: list[str], b: list[str]) -> list[bool]:
    """Which lines of ``a`` a longest common subsequence of ``a`` and ``b`` holds, in space linear in both: bit-parallel
    rows for small tables, and larger ones parted where the two halves of ``a`` have most in common with ``b``."""
    out, work = [False] * len(a), [(0, len(a), 0, len(b))]
    while work:
        a0, a1, b0, b1 = work.pop()
        while a0 < a1 and b0 < b1 and a[a0] == b[b0]:
            out[a0] = True
            a0, b0 = a0 + 1, b0 + 1
        while a0 < a1 and b0 < b1 and a[a1 - 1] == b[b1 - 1]:
            a1, b1 = a1 - 1, b1 - 1
            out[a1] = True
        if a0 == a1 or b0 == b1:
            continue
        if a1 - a0 == 1 or (a1 - a0) * (b1 - b0) <= SMALL:
            rows: list[int] = []
            _row_of(a[a0:a1], b[b0:b1], rows)
            i, j = a1 - a0, b1 - b0
            while i and j:
                if rows[i - 1] >> (j - 1) & 1:
                    j -= 1
                else:
                    i -= 1
                    if not (i and not rows[i - 1] >> (j - 1) & 1):
                        out[a0 + i] = True
                        j -= 1
            continue
        mid, n = (a0 + a1) // 2, b1 - b0
        ahead = _lengths(_row_of(a[a0:mid], b[b0:b1]), n)
        behind = _lengths(_row_of(a[mid:a1][::-1], b[b0:b1][::-1]), n)[::-1]
        cut = b0 + int(np.argmax(ahead + behind))
        work += [(a0, mid, b0, cut), (mid, a1, cut, b1)]
    return out


def _common(a: str, b: str) -> int:
    n = min(len(a), len(b))
    return next((i for i in range(n) if a[i] != b[i]), n)


Lines = tuple[list[str], list[bool], list[bool]]


def main_text(page: Lines, *others: Lines) -> str:
    """The page's text; ``others`` are its neighbours, the nearest first."""
    lines, inside, outside = page
    shared = [False] * len(lines)
    if any(not i and not o for i, o in zip(inside, outside, strict=True)):  # lines that the markup says nothing about
        for other in others:
            found = shared_lines(lines, other[0])
            if other[0] and 2 * sum(s and not o for s, o in zip(found, outside, strict=True)) <= len(lines) - sum(outside):
                shared = found
                break
    return "\n".join(x for x, i, o, s in zip(lines, inside, outside, shared, strict=True) if not o and (i or not s))


def _bounds(keys: list[str], parts: int) -> tuple[list[str], dict[int, int]]:
    """Keys at which parts begin, and by part the number of tasks that hold it where it is more than one."""
    keys = sorted(keys)
    times = Counter(keys[i * len(keys) // parts] for i in range(1, parts) if keys)
    bounds, salts = [], {}
    for key, n in sorted(times.items()):
        bounds.append(key)
        if n > 1:
            salts[len(bounds)] = n
            bounds.append(key + "\0")  # the least key behind
    return bounds, salts


def _part_of(key: Column, bounds: list[str]) -> Column:
    """Number of bounds that aren't above the key, found in two steps."""
    if not bounds:
        return F.lit(0)
    size = max(1, int(len(bounds) ** 0.5))
    blocks = [bounds[i : i + size] for i in range(0, len(bounds), size)]
    heads = F.array(*[F.lit(b[0]) for b in blocks])
    coarse = F.size(F.filter(heads, lambda c: c <= key))
    body = F.array(*[F.array(*map(F.lit, b)) for b in blocks])
    return F.when(coarse == 0, F.lit(0)).otherwise((coarse - 1) * size + F.size(F.filter(F.get(body, coarse - 1), lambda c: c <= key))).cast("int")


def extract_main_text(pages: DataFrame, html_col: str = "html", url_col: str = "url", id_col: str = "page_id", parts: int | None = None) -> DataFrame:
    """Adds ``text`` and ``n_chars``; neither depends on ``parts``, the number of tasks.

    A null or empty html gives an empty text and is nobody's neighbour; a null url belongs to a host of its own, and so do all urls without a host;
    pages with equal host, path and html have the same text, and are no neighbours of each other; a page alone on its
    host is cleaned by its markup alone. Of two neighbours the one whose path has more in common is the nearer, the one
    before where both have as much. Pages of any length are read whole, in time and space linear in their size but for
    the alignment, whose time grows with the product of the numbers of lines over the word size. An empty table gives an
    empty result. Input columns named like an output column are replaced.
    """
    spark = pages.sparkSession
    parts = parts or spread(spark)
    url, text = F.coalesce(F.col(url_col), F.lit("")), F.coalesce(F.col(html_col), F.lit(""))
    host = F.lower(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)", 1))
    path = F.regexp_extract(url, r"^(?:[A-Za-z][A-Za-z0-9+.-]*://[^/?#]*)?([^?#]*)", 1)
    place = F.when(text == "", F.lit("\0")).otherwise(F.concat(F.translate(host, "\0", "\1"), F.lit("\0"), F.translate(path, "\0", "\1")))
    key = F.concat(place, F.lit("\0"), F.lpad(F.hex(F.xxhash64(text)), 16, "0"), F.lpad(F.hex(F.xxhash64(text, F.lit(1))), 16, "0"))
    total = pages.count()
    step = max(1, total // (PER_PART * parts))
    some = pages.withColumn("__place", F.monotonically_increasing_id()).where(F.pmod(F.xxhash64("__place"), F.lit(step)) == 0)
    bounds, salts = _bounds([r["k"] for r in some.select(key.alias("k")).collect()], parts)  # about PER_PART keys a part
    carried = [c for c in fresh(pages, "text", "n_chars").columns if c != html_col]
    own = pages.select(*[F.col(f"`{c}`") for c in carried], text.alias("__html"), key.alias("__key")).withColumn("__part", _part_of(F.col("__key"), bounds))
    ends = sorted((r["__part"], r["lo"], r["hi"]) for r in own.groupBy("__part").agg(F.min("__key").alias("lo"), F.max("__key").alias("hi")).collect())  # a row a part
    borders = [(a[2], b[0]) for a, b in zip(ends, ends[1:], strict=False)] + [(b[1], a[0]) for a, b in zip(ends, ends[1:], strict=False)]
    # task numbers: a part's tasks follow each other
    first, tasks = {}, 0
    for part in range(len(bounds) + 1):
        first[part] = tasks
        tasks += salts.get(part, 1)
    numbers = F.create_map(*[F.lit(x) for kv in first.items() for x in kv])
    many = F.coalesce(F.element_at(F.create_map(*[F.lit(x) for kv in salts.items() for x in kv]), F.col("__part")), F.lit(1)) if salts else F.lit(1)
    dealt = own.withColumn("__task", (F.element_at(numbers, F.col("__part")) + F.pmod(F.xxhash64(F.monotonically_increasing_id()), many)).cast("int")).withColumn("__own", F.lit(True))
    if borders:
        wanted = spark.createDataFrame([(k, list(range(first[p], first[p] + salts.get(p, 1)))) for k, p in borders], "__key string, tasks array<int>").groupBy("__key").agg(F.flatten(F.collect_list("tasks")).alias("tasks"))
        edge = own.join(F.broadcast(wanted), "__key").dropDuplicates(["__key"]).withColumn("__task", F.explode("tasks")).withColumn("__own", F.lit(False))  # two pages a part
        dealt = dealt.unionByName(edge.select(*dealt.columns))
    ranged = dealt.select(*carried, "__html", "__key", "__own", "__task").repartitionById(tasks, F.col("__task")).sortWithinPartitions("__key", "__own")
    n = len(carried)
    kinds = own.select(*carried).schema.add("text", "string", False).add("n_chars", "long", False)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        before = here = None  # (host, path, lines) of the last page and of the page to be settled
        last, waiting = None, 0
        texts: list[str] = []
        kept: list[pa.RecordBatch] = []

        def settle(after) -> str:
            near = [x for x in (before, after) if x and x[0] == here[0]]
            near.sort(key=lambda x: -_common(x[1], here[1]))
            return main_text(here[2], *[x[2] for x in near])

        for batch in batches:
            mine = batch.column(n + 2)
            kept.append(pa.RecordBatch.from_arrays(batch.columns[:n], names=batch.schema.names[:n]).filter(mine))
            for page, key, owned in zip(batch.column(n), batch.column(n + 1).to_pylist(), mine.to_pylist(), strict=True):
                if key != last:
                    host, path, _ = key.split("\0")
                    after = (host, path, lines_of(page.as_py()))
                    if waiting:
                        texts += [settle(after)] * waiting
                    before, here, last, waiting = here, after, key, 0
                waiting += owned
            while kept and len(texts) >= kept[0].num_rows:
                done = kept.pop(0)
                if done.num_rows:
                    yield _with_text(done, texts[: done.num_rows])
                    texts = texts[done.num_rows :]
        if waiting:
            texts += [settle(None)] * waiting
        for done in kept:
            if done.num_rows:
                yield _with_text(done, texts[: done.num_rows])
                texts = texts[done.num_rows :]

    return ranged.mapInArrow(run, kinds)


def _with_text(batch: pa.RecordBatch, texts: list[str]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([*batch.columns, pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=[*batch.schema.names, "text", "n_chars"])
