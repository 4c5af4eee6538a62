"""HTML extraction by nearest-URL page differencing, with the page's own structure as referee.

Pages are put in order by host, path and id; each is paired with the one before it on its host (the first
with the one after). Pages next to each other with the same lines are copies, which would say that all is
template: they are passed over for the next that differs. The lines (blocks of text) of every pair are aligned by a longest
common subsequence, and what both share is template text and deleted.

Alone, differencing can't give right results: menus and adverts can differ from page to page, and articles
can share lines (copies, quotations). So each line also has a role from the markup it stands in:
  furniture  menus, page headers, footers, sidebars, notices, adverts, forms, reader comments: deleted always;
  main       inside <article>, <main> or role=main and not furniture: kept also where shared;
  body       the rest: deleted where shared, also beside main lines.
Scripts, styles, templates, the head and markup are no lines.

Order of pages: a range-partitioned sort of keys only, in whose partitions each page finds the one before; what a partition
needs of those before it is one row of each (the driver sees that row). Line digests, not pages, travel to the neighbour;
blocks are compressed before the one shuffle that joins them to it.

Defined cases: a null html is an empty page with an empty text; a null url has host and path ""; a page alone
on its host has no pair; repeated rows are extracted each (as one page for the pairing); an empty table gives an empty result;
other columns are ignored.
"""

from __future__ import annotations

import html as entities
import json
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tidemark.llm.base import ascii_lower, cut, partitions, table

#: Element names by what they do to text.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
SILENT = frozenset("script style noscript template svg math canvas iframe object audio video head title textarea select button".split())
BLOCKS = frozenset("address article aside blockquote body dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol option p pre search section summary table tbody td tfoot th thead tr ul".split())
FURNITURE = frozenset("nav aside footer form menu dialog search".split())
FURNITURE_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alertdialog alert menu menubar toolbar".split())
#: Words of class and id attributes that mark furniture; the second set only outside main text.
FURNITURE_WORDS = frozenset("ad ads advert adverts advertisement advertising sponsor sponsored promo promotion cookie cookies consent gdpr notice popup modal overlay newsletter subscribe subscription sidebar nav navbar navigation menu breadcrumb breadcrumbs footer comment comments disqus respond share sharing social related recommended widget toolbar pagination pager login signup skip".split())
OUTER_WORDS = frozenset("header masthead banner topbar copyright legal alert".split())
_SELF_CLOSING = {"p": {"p"}, "li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^\"'>]|\"[^\"]*\"|'[^']*')*)>", re.S)
_ATTRIBUTE = re.compile(r"\b(class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))", re.I)
_SPLIT = re.compile(r"[^a-z0-9]+")
_ENDS = {t: re.compile(rf"</{t}\b[^>]*>", re.I) for t in ("script", "style", "textarea", "title", "noscript", "template", "svg", "iframe")}

MAIN, BODY, OTHER = 1, 0, -1


def _role(tag: str, rest: str, outer: int) -> int:
    """The role of text below this tag; outer: the role around it."""
    if outer == OTHER:
        return OTHER
    if tag in FURNITURE or tag == "header" and outer != MAIN:
        return OTHER
    role = MAIN if tag in ("article", "main") else outer
    if rest:
        for name, a, b, c in _ATTRIBUTE.findall(rest):
            words = {w for w in _SPLIT.split((a or b or c).lower()) if w}
            if name.lower() == "role":
                if words & FURNITURE_ROLES:
                    return OTHER
                if "main" in words:
                    role = MAIN
            elif tag not in ("html", "body", "main", "article") and (words & FURNITURE_WORDS or outer != MAIN and words & OUTER_WORDS):
                return OTHER
    return role


def blocks(page: str | None) -> list[tuple[int, str]]:
    """(role, text) of each block of a page, in order; blocks without text are left out."""
    page = page or ""
    out: list[tuple[int, str]] = []
    held: list[str] = []
    stack: list[tuple[str, int]] = []
    role = BODY

    def end_block() -> None:
        if held:
            text = " ".join(entities.unescape("".join(held)).split())
            held.clear()
            if text:
                out.append((role, text))

    at = 0
    while m := _TOKEN.search(page, at):
        if m.start() > at:
            held.append(page[at : m.start()])
        at = m.end()
        if m[2] is None:
            if m[0].startswith("<![CDATA["):
                held.append(entities.escape(m[0][9:].removesuffix("]]>")))
            continue
        tag, opening = m[2].lower(), not m[1]
        if tag == "br":
            held.append(" ")
        elif opening and tag in SILENT:
            if tag in BLOCKS or tag in ("head", "title"):
                end_block()
            if tag in _ENDS:
                closed = _ENDS[tag].search(page, at)
                at = closed.end() if closed else len(page)
            elif not m[3].endswith("/"):
                low = re.compile(rf"</{re.escape(tag)}\b[^>]*>|<body\b" if tag == "head" else rf"</{re.escape(tag)}\b[^>]*>", re.I).search(page, at)
                at = (low.start() if low[0].lower().startswith("<body") else low.end()) if low else len(page)
        elif opening:
            if tag in BLOCKS:
                end_block()
                while stack and (stack[-1][0] in _SELF_CLOSING.get(tag, ())):
                    role = stack.pop()[1]
            if tag not in VOID and not (m[3].endswith("/") and tag not in BLOCKS):
                stack.append((tag, role))
                if tag in BLOCKS or m[3]:
                    new = _role(tag, m[3], role)
                    if new != role:
                        end_block()
                        role = new
        else:
            if tag in BLOCKS:
                end_block()
            for i in range(len(stack) - 1, -1, -1):
                if stack[i][0] == tag:
                    if stack[i][1] != role:
                        end_block()
                        role = stack[i][1]
                    del stack[i:]
                    break
    if at < len(page):
        held.append(page[at:])
    end_block()
    return out


def line_digest(text: str) -> int:
    return xxhash.xxh64_intdigest(text) - (1 << 63)


def shared_lines(a: list[int], b: list[int]) -> set[int]:
    """Places in a of one longest common subsequence of a and b.

    One bit per line of a in whole-number arithmetic; the rows are kept to walk back."""
    n, where = len(a), {}
    for i, x in enumerate(a):
        where[x] = where.get(x, 0) | 1 << i
    full, state, rows = (1 << n) - 1, (1 << n) - 1, []
    for y in b:
        hit = state & where.get(y, 0)
        state = ((state + hit) | (state - hit)) & full
        rows.append(state)
    out, i, j = set(), n - 1, len(b) - 1
    while i >= 0 and j >= 0:
        if rows[j] >> i & 1:
            i -= 1  # the line adds nothing here
        elif j and not rows[j - 1] >> i & 1:
            j -= 1  # it did so already with fewer lines of b
        else:
            out.add(i)
            i, j = i - 1, j - 1
    return out


def main_text(found: list[tuple[int, str]], other: list[int] | None) -> str:
    """The text that stays of a page's blocks, given the line digests of its nearest page."""
    shared = shared_lines([line_digest(t) for _, t in found], other) if other else set()
    return "\n".join(t for i, (r, t) in enumerate(found) if r == MAIN or r == BODY and i not in shared)


def _keyed(pages: DataFrame) -> DataFrame:
    return pages.select("page_id", "url", "html", F.xxhash64("page_id", "url", "html").alias("k"))


def _before(rows: Iterator[tuple], carry: tuple | None) -> Iterator[tuple]:
    """(k, host, near, first) of pages (k, host, same) in order. near: the last page before on the host that has other lines, or null;
    first: whether this page is the first on its host with other lines than the host's first pages.

    carry: (host, same, k, near) of the page before these rows."""
    host, same, last, near = carry or (None, None, None, None)
    for k, h, s in rows:
        first = h == host and s != same and near is None
        if h != host:
            near = None
        elif s != same:
            near = last
        host, same, last = h, s, k
        yield k, h, near, first


def _carried(ends: dict[int, dict], parts: int) -> dict[int, tuple | None]:
    """Of each partition what _before() needs of those before it. ends: of each partition with rows its first and last page and, where it
    has pages of more than one kind, the last one's near."""
    out, carry = {}, None
    for p in range(parts):
        out[p] = carry
        if e := ends.get(p):
            near = e["near"]
            if e["one"]:
                near = None if carry is None or carry[0] != e["host"] else carry[3] if carry[1] == e["same"] else carry[2]
            carry = (e["host"], e["same"], e["k"], near)
    return out


def nearest_pages(pages: DataFrame) -> DataFrame:
    """(k, near): of each page and the page to compare it with. pages: (k, page_id, url, same), same being a digest of the lines."""
    host = ascii_lower(F.regexp_extract(F.coalesce("url", F.lit("")), r"://([^/?#]*)", 1))
    path = F.regexp_extract(F.coalesce("url", F.lit("")), r"://[^/?#]*([^?#]*)", 1)
    keys = pages.select("k", "page_id", host.alias("host"), path.alias("path"), "same").dropDuplicates(["k"])
    order = ["host", "path", "page_id", "k"]
    placed = keys.repartitionByRange(partitions(pages.sparkSession), *order).sortWithinPartitions(*order)
    placed = cut(placed.select("k", "host", "same", F.monotonically_increasing_id().alias("at")))

    def rows(b: pa.RecordBatch) -> Iterator[tuple]:
        return zip(b.column("k").to_pylist(), b.column("host").to_pylist(), b.column("same").to_pylist(), strict=True)

    def ending(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, state, one = None, None, True
        for b in batches:
            for k, h, s in rows(b):
                if state is None:
                    part, state = b.column("at")[0].as_py() >> 33, (h, s, k, None)
                    continue
                if (h, s) != state[:2]:
                    # within the first run near is not known here, so the page that ends it is
                    one, near = False, state[2] if h == state[0] else None
                else:
                    near = state[3]
                state = (h, s, k, near)
        if state:
            yield pa.RecordBatch.from_pylist([{"p": part, "host": state[0], "same": state[1], "k": state[2], "near": state[3], "one": one}], pa.schema([("p", pa.int64()), ("host", pa.string()), ("same", pa.int64()), ("k", pa.int64()), ("near", pa.int64()), ("one", pa.bool_())]))

    ends = {r["p"]: r.asDict() for r in placed.mapInArrow(ending, "p long, host string, same long, k long, near long, one boolean").collect()}  # a row per partition
    carried = _carried(ends, max(ends, default=-1) + 1)

    def paired(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        carry, begun = None, False
        for b in batches:
            if not b.num_rows:
                continue
            if not begun:
                carry, begun = carried[b.column("at")[0].as_py() >> 33], True
            found = list(_before(rows(b), carry))
            k, h, near, first = map(list, zip(*found, strict=True))
            carry = (h[-1], b.column("same")[-1].as_py(), k[-1], near[-1])
            yield pa.RecordBatch.from_arrays([pa.array(k, pa.int64()), pa.array(h, pa.string()), pa.array(near, pa.int64()), pa.array(first, pa.bool_())], ["k", "host", "near", "first"])

    found = placed.mapInArrow(paired, "k long, host string, near long, first boolean")
    after = found.where("first").select("host", F.col("k").alias("near"))
    begin = found.where(F.col("near").isNull()).select("k", "host").join(after, "host").select("k", "near")
    return found.where(F.col("near").isNotNull()).select("k", "near").unionByName(begin)


def extract(pages: DataFrame) -> DataFrame:
    """Per row: page_id, url, text, n_chars."""
    pages = _keyed(pages)

    def digests(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            lines = [[line_digest(t) for _, t in blocks(x.as_py())] for x in b.column("html")]
            same = [xxhash.xxh64_intdigest(np.array(x, dtype=np.int64).tobytes()) - (1 << 63) for x in lines]
            yield pa.RecordBatch.from_arrays([b.column("k"), b.column("page_id").cast(pa.int64()), b.column("url"), pa.array(lines, pa.list_(pa.int64())), pa.array(same, pa.int64())], ["k", "page_id", "url", "lines", "same"])

    def packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        z = zstandard.ZstdCompressor(level=3)
        for b in batches:
            held = [z.compress(json.dumps(blocks(x.as_py()), ensure_ascii=False).encode("utf-8", "surrogatepass")) for x in b.column("html")]
            yield pa.RecordBatch.from_arrays([b.column("k"), b.column("page_id").cast(pa.int64()), b.column("url"), pa.array(held, pa.binary())], ["k", "page_id", "url", "blocks"])

    def texts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        z = zstandard.ZstdDecompressor()
        for b in batches:
            out = [main_text([tuple(p) for p in json.loads(z.decompress(x.as_py()))], o.as_py()) for x, o in zip(b.column("blocks"), b.column("lines"), strict=True)]
            yield pa.RecordBatch.from_arrays([b.column("page_id"), b.column("url"), pa.array(out, pa.string()), pa.array([len(t) for t in out], pa.int64())], ["page_id", "url", "text", "n_chars"])

    lined = cut(pages.mapInArrow(digests, "k long, page_id long, url string, lines array<long>, same long"))
    lines = lined.select(F.col("k").alias("near"), "lines").dropDuplicates(["near"])
    theirs = nearest_pages(lined).join(lines, "near").select("k", "lines")
    own = pages.select("k", "page_id", "url", "html").mapInArrow(packed, "k long, page_id long, url string, blocks binary")
    return own.join(theirs, "k", "left").select("page_id", "url", "blocks", "lines").mapInArrow(texts, "page_id long, url string, text string, n_chars long")


def op3_html_text(spark, sf_dir):
    return extract(table(spark, sf_dir, "pages"))
