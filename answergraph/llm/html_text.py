"""Main text of web pages: rules for what is never text, and removal of subtrees that recur across a site.

Every page is parsed once (tolerantly: void elements, implied end tags, unclosed and cut-off markup).  A page with an
article (or main) element gives that element's text, any other page the whole body.  Within that, elements have their
subtrees hashed; Spark counts each hash by host over different articles (or main elements, or pages), and subtrees
in many of them are templates, which every page of the host loses.  In an article or main element these are containers
(boxes, lists, tables): a paragraph, heading or list item that other articles have too is the author's, and stays.
Articles that share their prose count once, so copies of an article on one host do not delete each other's boxes.
"""

from __future__ import annotations

import html as entities
import json
import re
import zlib

import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Scratch, fit_columns, table

#: A subtree is a template if so many different articles, main elements or pages of the host hold it, whatever the host's size.
MIN_PAGES = 5

# Fixed names of HTML elements by their role in the standard.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title xmp iframe noembed noframes noscript".split())
NEVER = frozenset(
    "script style noscript template nav footer aside form button select textarea iframe svg canvas object embed audio "
    "video dialog head menu title datalist map xmp noembed noframes".split()
)
BLOCK = frozenset(
    "address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form "
    "h1 h2 h3 h4 h5 h6 header hgroup hr html li main menu nav ol p pre section summary table tbody tfoot thead tr ul".split()
)
#: Blocks that hold an article's own running text, and parts of tables that are no box by themselves.
PROSE = frozenset("p h1 h2 h3 h4 h5 h6 li dt dd blockquote pre figcaption address summary tr tbody thead tfoot hr".split())
CLOSES_P = BLOCK - {"body", "html", "li", "dd", "dt", "tr", "tbody", "tfoot", "thead"}
ENDS_BEFORE = {  # an element that a new one of these names ends, and where the search for it stops
    "li": ({"li"}, {"ul", "ol", "menu", "dir"}), "dt": ({"dt", "dd"}, {"dl"}), "dd": ({"dt", "dd"}, {"dl"}),
    "tr": ({"tr"}, {"table"}), "td": ({"td", "th"}, {"tr", "table"}), "th": ({"td", "th"}, {"tr", "table"}),
    "option": ({"option"}, {"select", "datalist"}),
}
# Words of class and id attributes, and roles, that mark what is not the article.
MARKS = frozenset(
    "ad ads adsense advert adverts advertisement advertising banner breadcrumb breadcrumbs comment comments commentlist "
    "consent cookie cookies disclaimer disqus footer gdpr masthead menu modal nav navbar navigation newsletter notice "
    "notification pager pagination popup promo promotion promoted recommended related replies respond share sharing "
    "sidebar signup skyscraper social sponsor sponsored subscribe subscription toolbar widget".split()
)
ROLES = frozenset("navigation banner contentinfo complementary search form dialog alertdialog menu menubar toolbar alert".split())

TAG = re.compile(r"<(?:!--(?:.*?)(?:-->|--!>|\Z)|[!?][^>]*(?:>|\Z)|(/?)([a-zA-Z][^\s/>]*)((?:[^>=]|=\s*(?:\"[^\"]*(?:\"|\Z)|'[^']*(?:'|\Z))?)*+)(>|\Z)|/[^a-zA-Z>][^>]*(?:>|\Z)|/?>)", re.S)
ATTRIBUTE = re.compile(r"([^\s\"'>/=]+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?")
WORD = re.compile(r"[a-z0-9]+")
PRIME, BASE = (1 << 61) - 1, 0x1F3D5B79A2C4E687 % ((1 << 61) - 1)


class Element:
    __slots__ = ("tag", "start", "end", "parent", "skip", "main")

    def __init__(self, tag, start, parent, skip, main):
        self.tag, self.start, self.end, self.parent, self.skip, self.main = tag, start, None, parent, skip, main


def host_of(url: str | None) -> str:
    m = re.match(r"\s*(?:[a-zA-Z][\w+.-]*:)?//(?:[^/?#@]*@)?(\[[^\]]*\]|[^/?#:]*)", url or "")
    return m.group(1).lower() if m else ""


def parse(page: str) -> tuple[list, list[Element]]:
    """Events in page order (text, or ("<" tag attributes) and (">" tag)) and the elements with the events they span."""
    events: list = []
    elements: list[Element] = []
    stack: list[Element] = []

    def close(element: Element) -> None:
        while stack:
            top = stack.pop()
            events.append((">", top.tag))
            top.end = len(events)
            if top is element:
                return

    def find(names, stops) -> Element | None:
        for e in reversed(stack):
            if e.tag in names:
                return e
            if e.tag in stops:
                return None
        return None

    at, raw = 0, None
    scan = TAG.search
    while at < len(page):
        if raw:  # raw text runs to its own end tag
            m = re.compile(rf"</{raw}(?=[\s/>]|\Z)[^>]*>?", re.I).search(page, at)
            if raw not in NEVER or raw == "title":
                events.append(page[at:m.start() if m else len(page)])
            at = m.end() if m else len(page)
            close(stack[-1])
            raw = None
            continue
        m = scan(page, at)
        if m is None:
            events.append(page[at:])
            break
        if m.start() > at:
            events.append(page[at:m.start()])
        at = m.end()
        if m.group(2) is None:
            continue
        tag, attrs = m.group(2).lower(), m.group(3)
        if not m.group(4):
            break  # the page ends inside a tag
        if m.group(1):
            if tag == "br":
                events.append(("<", "br", ""))
            elif (e := find({tag}, {"table"} if tag in ("p", "li") else ())) is not None:
                close(e)
            continue
        if tag in CLOSES_P and (e := find({"p"}, {"table", "td", "th", "button", "caption", "object"})) is not None:
            close(e)
        elif tag in ENDS_BEFORE and (e := find(*ENDS_BEFORE[tag])) is not None:
            close(e)
        events.append(("<", tag, attrs))
        if tag in VOID:
            continue
        up = stack[-1] if stack else None
        marks, role, hidden = set(), "", False
        if attrs.strip():
            for name, a, b, c in ATTRIBUTE.findall(attrs):
                name, value = name.lower(), (a or b or c).lower()
                if name in ("class", "id"):
                    marks.update(WORD.findall(value))
                elif name == "role":
                    role = value
                elif name == "hidden" or name == "aria-hidden" and value == "true" or name == "style" and re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", value):
                    hidden = True
        inside = up.main if up else ""
        root = tag in ("html", "body")
        skip = bool(up and up.skip) or tag in NEVER or hidden or role in ROLES or not root and (bool(marks & MARKS) or not inside and (tag == "header" or "header" in marks))
        main = inside or ("article" if tag == "article" else "main" if tag == "main" or role == "main" else "") if not skip else ""
        if not skip and tag == "article":
            main = "article"
        e = Element(tag, len(events) - 1, up, skip, main)
        elements.append(e)
        stack.append(e)
        if tag in RAW and not attrs.rstrip().endswith("/"):
            raw = tag
    while stack:
        close(stack[-1])
    return events, elements


def regions_of(events: list, elements: list[Element], drop: bytearray) -> list[Element] | None:
    """The elements that hold the page's text: articles, else main elements, else none (None: the whole body counts).

    Articles in a main element stand for it only if one of them has at least as much text as it has outside of them;
    shorter ones are teasers.  Articles outside of a main element that has text are none of the page's own.
    """
    size = [0]
    for i, e in enumerate(events):
        size.append(size[-1] + (len("".join(e.split())) if isinstance(e, str) and not drop[i] else 0))
    length = lambda e: size[e.end] - size[e.start]
    outer = [e for e in elements if e.main and not e.skip and (e.parent is None or e.parent.main != e.main)]
    articles, mains = [e for e in outer if e.main == "article"], [e for e in outer if e.main == "main"]
    if not any(map(length, mains)):
        return articles or mains or None
    inner = [e for e in articles if e.parent is not None and e.parent.main == "main"]
    own = sum(map(length, mains)) - sum(map(length, inner))
    return inner if inner and max(map(length, inner)) >= own else mains


def pieces_of(events: list, elements: list[Element], page_hash: int = 0) -> tuple[list, list[tuple[int, int, int, int]]]:
    """The text in pieces (None ends a block), and (subtree, unit, from, to) of the elements that may be templates.

    A subtree is a rolling hash over the events it spans; from and to are the pieces in it.  Its unit is what it is
    counted over: the outermost article around it, else the main element, else the page.  Such an article or main
    element and what holds one is never a template itself, nor is a link or other inline element amid a block, nor
    running text in an article or main element.  Pages differ if any character does; articles and main elements by the
    two lowest hashes of their running text's blocks, which most near copies share.
    """
    drop = bytearray(len(events) + 1)
    for e in elements:
        if e.skip:
            drop[e.start:e.end] = b"\1" * (e.end - e.start)
    regions = regions_of(events, elements, drop)
    take = bytearray((b"\1" if regions is None else b"\0") * (len(events) + 1))
    for e in regions or ():
        take[e.start:e.end] = b"\1" * (e.end - e.start)
    pieces, at = [], []
    for i, e in enumerate(events):
        at.append(len(pieces))
        if isinstance(e, str):
            if take[i] and not drop[i]:
                pieces.append(e)
        elif e[1] in BLOCK:
            if pieces and pieces[-1] is not None:
                pieces.append(None)
        elif take[i] and e[1] in ("br", "td", "th", "img", "option"):
            pieces.append(" ")
    at.append(len(pieces))

    unit: dict[Element, Element | None] = {}
    holders = set()
    for e in elements:  # parents come first
        up = unit.get(e.parent) if e.parent is not None else None
        if e.main and not e.skip and (e.parent is None or e.parent.main != e.main):
            unit[e], up = e, e.parent
            while up is not None and up not in holders:
                holders.add(up)
                up = up.parent
        else:
            unit[e] = up
    shown, opens, shuts = [0], [True], [True] * (len(pieces) + 1)  # text so far; whether a block starts or ends here
    for p in pieces:
        shown.append(shown[-1] + bool(p and not p.isspace()))
        opens.append(p is None or opens[-1] and p.isspace())
    for k in range(len(pieces) - 1, -1, -1):
        shuts[k] = pieces[k] is None or shuts[k + 1] and pieces[k].isspace()
    prose: dict[Element, bool] = {}
    for e in elements:
        prose[e] = e.tag in PROSE or e.tag not in BLOCK and e.parent is not None and prose[e.parent]
    texts = [
        e for e in elements
        if take[e.start] and not drop[e.start] and unit[e] is not e and e not in holders and e.tag not in ("html", "body", "head")
        and shown[at[e.end]] > shown[at[e.start]]
    ]
    inside = [e for e in texts if (unit[e] is None or not prose[e]) and (e.tag in BLOCK or opens[at[e.start]] and shuts[at[e.end]])]
    if not inside:
        return pieces, []
    prefix, powers = [0], [1]
    for e in events:
        one = xxhash.xxh64_intdigest(" ".join((e if isinstance(e, str) else "\0".join(e)).split()))
        prefix.append((prefix[-1] * BASE + one + 1) % PRIME)
        powers.append(powers[-1] * BASE % PRIME)
    span = lambda e: (prefix[e.end] - prefix[e.start] * powers[e.end - e.start]) % PRIME
    length = [0]
    for p in pieces:
        length.append(length[-1] + len((p or "").strip()))
    size = lambda e: length[at[e.end]] - length[at[e.start]]
    wraps = {e for e in unit if unit[e] is e}  # the unit, and boxes that hold at least half of its text
    for e in texts:
        if unit[e] is not None and not prose[e] and e.parent in wraps and 2 * size(e) >= size(unit[e]):
            wraps.add(e)
    own: dict[Element, set[int]] = {}
    for e in texts:
        if e.tag in PROSE and e.parent in wraps:
            own.setdefault(unit[e], set()).add(span(e))

    def sketch(e: Element) -> int:
        low = sorted(own.get(e, ()))[:2]
        return (low[0] * BASE + low[-1]) % PRIME if low else span(e)

    units = {e: sketch(e) for e in {unit[e] for e in inside} if e is not None}
    return pieces, [(span(e), units.get(unit[e], page_hash), at[e.start], at[e.end]) for e in inside]


def joined(pieces: list, spans=()) -> str:
    """Blocks of the pieces outside the spans, one a line."""
    pieces = list(pieces)
    for start, end in spans:
        pieces[start:end] = [None if p is None else "" for p in pieces[start:end]]
    blocks, run = [], []
    for p in [*pieces, None]:
        if p is not None:
            run.append(p)
        elif run:
            block = " ".join(entities.unescape("".join(run)).split())
            if block:
                blocks.append(block)
            run.clear()
    return "\n".join(blocks)


def text_of(events: list, elements: list[Element], templates: frozenset = frozenset()) -> str:
    """Text of the page's articles, main element or body without these templates."""
    pieces, found = pieces_of(events, elements)
    return joined(pieces, [(start, end) for subtree, _, start, end in found if subtree in templates])


def packed(pieces: list) -> bytes:
    """Pieces as they are written and shuffled: compressed one page at a time, since shuffles compress little."""
    return zlib.compress(json.dumps(pieces, ensure_ascii=False, separators=(",", ":")).encode("utf-8", "surrogatepass"))


def unpacked(data: bytes) -> list:
    return json.loads(zlib.decompress(data).decode("utf-8", "surrogatepass"))


FOUND = "array<struct<subtree:bigint,unit:bigint,first:int,last:int>>"


def page_batches():
    found_type = pa.list_(pa.struct([("subtree", pa.int64()), ("unit", pa.int64()), ("first", pa.int32()), ("last", pa.int32())]))

    def run(batches):
        part, row = TaskContext.get().partitionId(), 0
        for batch in batches:
            cols: list[list] = [[] for _ in range(6)]
            for page_id, url, page in zip(*(batch.column(c).to_pylist() for c in ("page_id", "url", "html"))):
                page_hash = xxhash.xxh64_intdigest(page or "") >> 1
                pieces, found = pieces_of(*parse(page or ""), page_hash)
                for col, value in zip(cols, ((part << 40) + row, page_id, url, host_of(url), packed(pieces), found)):
                    col.append(value)
                row += 1
            kinds = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.binary(), found_type)
            yield pa.RecordBatch.from_arrays(
                [pa.array(c, k) for c, k in zip(cols, kinds)], names=["row", "page_id", "url", "host", "pieces", "found"]
            )

    return run


def text_batches():
    def run(batches):
        for batch in batches:
            texts = [
                joined(unpacked(pieces), [(s["first"], s["last"]) for s in spans or ()])
                for pieces, spans in zip(batch.column("pieces").to_pylist(), batch.column("spans").to_pylist())
            ]
            yield pa.RecordBatch.from_arrays([batch.column("page_id"), batch.column("url"), pa.array(texts, pa.string())], names=["page_id", "url", "text"])

    return run


def site_templates(parsed: DataFrame) -> DataFrame:
    """(host, subtree) of the subtrees in many different units (articles, main elements, pages) of a host.

    Equal units count once.  Each (host, subtree, unit) is made distinct before it is counted, and counts are combined
    before the shuffle, so neither a large host nor a ubiquitous subtree gathers in one task.
    """
    units = parsed.select("host", F.explode("found").alias("f")).select("host", "f.subtree", "f.unit").distinct()
    counts = units.groupBy("host", "subtree").agg(F.count("*").alias("n"))
    return counts.where(F.col("n") >= MIN_PAGES).select("host", "subtree")


def main_texts(pages: DataFrame) -> DataFrame:
    """page_id, url, text and n_chars of every page.

    Null pages count as empty; a page without text gives an empty text; a null url belongs to the host ''.  Repeated
    rows are extracted alike (and count once for templates).  Other columns are ignored; an empty table gives an
    empty result.
    """
    scratch = Scratch(pages.sparkSession, "html")
    pages = fit_columns(pages, {"page_id": "long", "url": "string", "html": "string"})
    schema = f"row long, page_id long, url string, host string, pieces binary, found {FOUND}"
    parsed = scratch.save(pages.mapInArrow(page_batches(), schema), "parsed")
    templates = scratch.save(site_templates(parsed), "templates")
    # a page's own templates: no more than it has elements
    own = parsed.select("row", "host", F.explode("found").alias("f")).select("row", "host", "f.*").join(templates, ["host", "subtree"])
    own = own.groupBy("row").agg(F.collect_list(F.struct("first", "last")).alias("spans"))
    out = parsed.select("row", "page_id", "url", "pieces").join(own, "row", "left").select("page_id", "url", "pieces", "spans")
    out = out.mapInArrow(text_batches(), "page_id long, url string, text string")
    return out.withColumn("n_chars", F.length("text").cast("long"))


def op6_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return main_texts(table(spark, sf_dir, "pages"))


QUERIES = {"op6_html_text": op6_html_text}
