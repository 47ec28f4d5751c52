"""Main text of web pages: page differencing with the nearest URL, led by the markup.

Pages are ordered by host, URL path and id.  Each page is compared with the neighbour of
its host whose path shares the longer prefix (the one before it on a tie).  Both pages'
text blocks are aligned by a longest common subsequence; blocks in it are shared.

The alignment is asked first: a shared block goes, unless it is part of an ``article`` or
``main`` (articles quote each other).  Of the blocks that are not shared, the markup decides
where it says what they are: those inside ``article`` or ``main`` stay; menus, headers,
footers, sidebars, notices, adverts, forms and reader comments go (menus rotate).  Blocks
that it leaves open stay only on pages without an article.  ``differenced`` alone, without
the markup, is there for pages that have none of it.

One narrow pass finds ranges of about ``range_rows`` pages in that order and each range's
first and last key; a range also gets the last page of the one before it and the first of
the one behind it.  One shuffle by range then brings all neighbours together: a host of any
size is spread over tasks, nothing is written, a task holds three pages at a time, and no
result depends on where the order is cut.

Null and empty html gives an empty text; pages cut off inside a tag lose that tag only.
Null URLs form a host of their own.  Repeated rows and equal URLs are neighbours in order of
their ids, then of a hash of their html.  Empty tables give no rows.
"""

from __future__ import annotations

import html as entities
import json
import math
import re

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import table

MAIN, OPEN, AWAY = "main", "open", "away"
#: Ranges at most: their first and last keys travel with the plan.  Beyond it, ranges hold more pages.
MOST_RANGES = 4_096
_TAG = re.compile(r"""<!--.*?(?:-->|\Z)|<(?:[!?])[^>]*(?:>|\Z)|<(/?)([A-Za-z][A-Za-z0-9:-]*)((?:[^'">]|"[^"]*"|'[^']*')*+)(?:>|\Z|["'][^>]*(?:>|\Z))""", re.DOTALL)
# What the elements of HTML are for.
_SKIPPED = frozenset("script style noscript template svg math iframe object canvas audio video select textarea button head title datalist".split())
_AWAY = frozenset("nav aside footer form dialog menu".split())
_HOLDERS = frozenset("article main div section nav aside footer header form ul ol dl table body html blockquote figure dialog menu fieldset details".split())
_BLOCKS = _HOLDERS | frozenset("p h1 h2 h3 h4 h5 h6 li dt dd tr td th thead tbody tfoot caption pre address figcaption hr summary legend option label".split()) - {"label"}
_ENDS_ITSELF = frozenset("p h1 h2 h3 h4 h5 h6 li dt dd td th tr pre address figcaption summary caption".split())
_VOID = frozenset("br hr img input meta link area base col embed source track wbr".split())
_NAMES = re.compile(
    r"(?:^|[-_\s])(?:nav(?:bar|igation)?|menu|header|masthead|footer|side-?bar|aside|ads?|advert\w*|banner|promo\w*|sponsor\w*|cookies?|consent|notices?|alert|popup|modal|newsletter|subscribe|signup|login|search|form|comments?|replies|reply|respond|disqus|discussion|related|recommend\w*|share|sharing|social|breadcrumbs?|pagination|pager|skip|widget|toolbar|copyright|legal|disclaimer)(?:$|[-_\s])",
    re.I,
)
_MARKED = re.compile(r"""\b(class|id|role|hidden|aria-hidden|style)(?:\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+))?""", re.I)
_ROLES_AWAY = frozenset("navigation banner contentinfo complementary search form dialog alert menu menubar alertdialog".split())


def _zone(tag: str, attributes: str, around: str) -> str:
    if around == AWAY or tag in _AWAY:
        return AWAY
    if attributes:
        for name, value in _MARKED.findall(attributes):
            name, value = name.lower(), value.strip("\"'")
            if name == "hidden" or name == "aria-hidden" and value == "true" or name == "style" and re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", value, re.I):
                return AWAY
            if name == "role" and value.lower() in _ROLES_AWAY or name in ("class", "id") and tag not in ("body", "html", "article", "main") and _NAMES.search(value):
                return AWAY
            if name == "role" and value.lower() in ("main", "article"):
                return MAIN
    if tag in ("article", "main"):
        return MAIN
    return AWAY if tag == "header" and around != MAIN else around


def blocks(html: str | None) -> list[tuple[str, str]]:
    """(text, zone) of a page's text blocks, in page order; white space is one blank, empty blocks are left out."""
    out: list[tuple[str, str]] = []
    open_tags: list[tuple[str, str]] = []  # element, zone inside it
    parts: list[str] = []
    zone, at, page = OPEN, 0, html or ""

    def end_block():
        if parts:
            text = " ".join("".join(parts).split())
            parts.clear()
            if text:
                out.append((text, zone))

    while at < len(page):
        m = _TAG.search(page, at)
        if m is None:
            parts.append(entities.unescape(page[at:]))
            break
        if m.start() > at:
            parts.append(entities.unescape(page[at : m.start()]))
        at, tag = m.end(), (m[2] or "").lower()
        if not tag:
            continue
        if m[1]:
            if tag in _BLOCKS:
                end_block()
                if any(t == tag for t, _ in open_tags):
                    while open_tags.pop()[0] != tag:
                        pass
                    zone = open_tags[-1][1] if open_tags else OPEN
        elif tag in _SKIPPED:
            close = re.compile(rf"</{tag}\b[^>]*(?:>|\Z)", re.I).search(page, at)
            if not m[3].endswith("/"):
                at = close.end() if close else len(page)
            parts.append(" ")
        elif tag in _VOID:
            if tag == "hr":
                end_block()
            elif tag in ("br", "img", "wbr"):
                parts.append("" if tag == "wbr" else " ")
        elif tag in _BLOCKS:
            end_block()
            while open_tags and open_tags[-1][0] in _ENDS_ITSELF and (tag in _HOLDERS or tag in _ENDS_ITSELF) and not (open_tags[-1][0] in ("li", "dd", "dt", "td", "th", "tr") and tag not in ("li", "dd", "dt", "td", "th", "tr")):
                open_tags.pop()
            zone = _zone(tag, m[3], open_tags[-1][1] if open_tags else OPEN)
            open_tags.append((tag, zone))
        elif m[3] and _zone(tag, m[3], OPEN) == AWAY and not m[3].endswith("/"):  # an inline element that is marked as none of the text
            close = re.compile(rf"</{tag}\b[^>]*(?:>|\Z)", re.I).search(page, at)
            at = close.end() if close else at
    end_block()
    return out


def shared(a: list, b: list) -> set[int]:
    """Indices of ``a`` in one longest common subsequence of a and b (bit-parallel, exact)."""
    where: dict = {}
    for j, x in enumerate(b):
        where[x] = where.get(x, 0) | 1 << j
    full = (1 << len(b)) - 1
    rows, v = [], full
    for x in a:
        hit = v & where.get(x, 0)
        v = ((v + hit) | (v - hit)) & full
        rows.append(v)
    out, i, j = set(), len(a) - 1, len(b) - 1
    length = lambda i, j: (j + 1) - (rows[i] & ((1 << (j + 1)) - 1)).bit_count() if i >= 0 and j >= 0 else 0
    while i >= 0 and j >= 0:
        if length(i, j) == length(i - 1, j):
            i -= 1
        elif length(i, j) == length(i, j - 1):
            j -= 1
        else:
            out.add(i)
            i, j = i - 1, j - 1
    return out


def differenced(own: list[str], other: list[str]) -> list[str]:
    """The lines of a page that its partner does not share."""
    gone = shared(own, other)
    return [x for i, x in enumerate(own) if i not in gone]


def decided(own: list[tuple[str, str]], gone: set[int]) -> tuple[list[int], int]:
    """(indices of the blocks that stay, how many the alignment removed): see the module's text for the order of the rules."""
    out = {i for i in gone if own[i][1] != MAIN}
    has_article = any(z == MAIN for _, z in own)
    return [i for i, (_, z) in enumerate(own) if i not in out and (z == MAIN or z == OPEN and not has_article)], len(out)


def main_text(own: list[tuple[str, str]], gone: set[int]) -> str:
    return "\n".join(own[i][0] for i in decided(own, gone)[0])


def _prefix(a: str, b: str) -> int:
    n = 0
    for x, y in zip(a, b, strict=False):
        if x != y:
            break
        n += 1
    return n


def _key() -> Column:
    return F.struct("host", "path", "page_id")


def _ranges(keys: DataFrame, range_rows: int) -> list[tuple]:
    """(first key, last key) of disjoint ranges in order, from the keys alone: one row per range reaches the driver."""
    n = min(MOST_RANGES, max(1, math.ceil(keys.count() / range_rows)))
    per = keys.repartitionByRange(n, "host", "path", "page_id").groupBy(F.spark_partition_id()).agg(F.min(_key()).alias("low"), F.max(_key()).alias("high"))
    none_first = lambda key: (key[0], key[1], key[2] is not None, key[2] or 0)
    return sorted(((tuple(r.low), tuple(r.high)) for r in per.collect()), key=lambda x: none_first(x[0]))


def _dealt(pages: DataFrame, ranges: list[tuple]) -> DataFrame:
    """Pages with their range ``p``; a range's first and last page also go, as guests, to the ranges beside it."""
    kind = "struct<host: string, path: string, page_id: bigint>"
    given = lambda value, type_: F.from_json(F.lit(json.dumps(value)), type_)  # noqa: E731  (a constant of the plan)
    as_json = lambda key: dict(zip(("host", "path", "page_id"), key, strict=True))
    lows, highs = [as_json(low) for low, _ in ranges], [as_json(high) for _, high in ranges]
    # Two steps of about the square root of all ranges each.
    step = max(1, math.isqrt(len(ranges)))
    reached = lambda keys: F.size(F.filter(keys, lambda low: low <= F.col("key")))
    placed = pages.withColumn("key", _key()).withColumn("top", reached(given(lows[::step], f"array<{kind}>")))
    inner = F.element_at(given([lows[i : i + step] for i in range(0, len(lows), step)], f"array<array<{kind}>>"), F.col("top"))
    placed = placed.withColumn("p", ((F.col("top") - 1) * step + reached(inner) - 1).cast("int"))
    home = F.struct(F.col("p").alias("p"), F.lit(False).alias("guest"))
    visit = lambda bounds, to, last: F.when((F.col("p") != last) & F.element_at(given(bounds, f"array<{kind}>"), F.col("p") + 1).eqNullSafe(F.col("key")), F.struct((F.col("p") + to).alias("p"), F.lit(True).alias("guest")))
    places = F.filter(F.array(home, visit(highs, 1, len(ranges) - 1), visit(lows, -1, 0)), lambda x: x.isNotNull())
    return placed.withColumn("to", F.explode(places)).select("page_id", "url", "html", "host", "path", "to.p", "to.guest")


def extract(pages: DataFrame, page_id: str = "page_id", url: str = "url", html: str = "html", range_rows: int = 1000) -> DataFrame:
    """(page_id, url, text, n_chars, n_blocks, n_shared, n_aligned_away, partner_id), one row per page row."""
    host = F.coalesce(F.regexp_extract("url", r"^(?:[A-Za-z][A-Za-z0-9+.-]*:)?//([^/?#]*)", 1), F.lit(""))
    path = F.coalesce(F.regexp_extract("url", r"^(?:(?:[A-Za-z][A-Za-z0-9+.-]*:)?//[^/?#]*)?([^?#]*)", 1), F.lit(""))
    named = lambda *more: pages.select(F.col(page_id).cast("long").alias("page_id"), F.col(url).alias("url"), *more).withColumn("host", F.lower(host)).withColumn("path", path)
    ranges = _ranges(named().select("host", "path", "page_id"), range_rows)
    schema = pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("text", pa.string()), *((c, pa.int64()) for c in ("n_chars", "n_blocks", "n_shared", "n_aligned_away", "partner_id"))])

    def result(before, page, after):
        near = [p for p in (before, after) if p and p[2:4] == page[2:4]]  # of the same range and host
        partner = max(near, key=lambda p: _prefix(p[4], page[4]), default=None)  # the first of equals: the one before
        gone = shared([t for t, _ in page[6]], [t for t, _ in partner[6]]) if partner else set()
        stays, away = decided(page[6], gone)
        text = "\n".join(page[6][i][0] for i in stays)
        return dict(zip(schema.names, (page[0], page[1], text, len(text), len(page[6]), len(gone), away, partner[0] if partner else None), strict=True))

    def run(batches):
        def rows():
            for batch in batches:
                for at in range(0, batch.num_rows, 64):
                    for r in batch.slice(at, 64).to_pylist():
                        yield r["page_id"], r["url"], r["p"], r["host"], r["path"], r["guest"], blocks(r["html"])
            yield None

        out, before, page = [], None, None
        for after in rows():
            if page and not page[5]:
                out.append(result(before, page, after))
                if len(out) == 256:
                    yield pa.RecordBatch.from_pylist(out, schema=schema)
                    out = []
            before, page = page, after
        yield pa.RecordBatch.from_pylist(out, schema=schema)

    if not ranges:
        return pages.sparkSession.createDataFrame([], _COLUMNS)
    near = _dealt(named(F.col(html).alias("html")), ranges).withColumn("h", F.xxhash64("html"))
    return near.repartition(len(ranges), "p").sortWithinPartitions("p", "host", "path", "page_id", "h").drop("h").mapInArrow(run, _COLUMNS)


_COLUMNS = "page_id long, url string, text string, n_chars long, n_blocks long, n_shared long, n_aligned_away long, partner_id long"


def op10_nearest_url_differencing(spark, sf_dir):
    return extract(table(spark, sf_dir, "pages"))
