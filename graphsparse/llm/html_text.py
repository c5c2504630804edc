"""Main text of web pages: site templates are found by counting element subtrees per host, and removed.

Method: every block-level element's subtree is hashed; Spark counts on how many different pages of a host each hash
stands; subtrees recurring across many of them are deleted. What a site writes anew on each page (an advert, a footer
with a date) doesn't recur, so elements whose tag, role or class names them as a menu, header, footer, side bar, notice,
advert, form, script, style or reader comment are deleted as well; a name that only hints at it (``related``) counts for
an element with at most half of the text. What is left inside the page's article (else its main element, else its
body) is the text, block by block.

Inside a marked article single text blocks (paragraphs, headings, list items) are never deleted as template: sentences
that several articles of a host share stay. Copies of a page count once, and a subtree that holds more than half of a
page's text is its content. Defined cases: null html is an empty page; a null url is a host of its own; repeated rows
give equal results; an empty table gives an empty result.
"""

from __future__ import annotations

import html as html_lib
import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsparse.llm import _words as W
from graphsparse.llm._io import beside, col, keep

#: A subtree is template if it stands on so many different pages of its host, and on this share of them.
MIN_PAGES, MIN_SHARE = 3, 0.1

# Element names by their role in a page, and words of class, id and role attributes that tell or hint.
_DROP = frozenset("nav header footer aside form script style noscript template iframe svg math select textarea button dialog title head object canvas audio video menu".split())
_BLOCK = frozenset("address article aside blockquote body br center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hr html li main menu nav ol option p pre section select summary table tbody td tfoot th thead tr ul".split()) - {"br"}
_TEXT_BLOCK = frozenset("p h1 h2 h3 h4 h5 h6 li dt dd blockquote pre td th tr figcaption".split())
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
_RAW = "script|style|textarea|title|noscript|iframe|xmp|svg|math|template"
_NAMES = frozenset("nav navbar navigation menu breadcrumb breadcrumbs footer colophon sidebar ad ads advert adverts advertisement advertising cookie cookies consent gdpr popup modal newsletter comment comments respond disqus contentinfo complementary pagination pager skip".split())
_VAGUE = frozenset("header masthead aside sponsor sponsored promo promotion notice alert overlay subscribe signup login share sharing social reply replies widget search related recommended banner dialog form toolbar".split())
_CLOSES = {"p": frozenset(["p"]), "li": frozenset(["li"]), "dt": frozenset(["dt", "dd"]), "dd": frozenset(["dt", "dd"]), "td": frozenset(["td", "th"]), "th": frozenset(["td", "th"]), "tr": frozenset(["tr", "td", "th"]), "option": frozenset(["option"])}
_SCOPE = frozenset("table ul ol dl body html article section div main aside nav header footer form blockquote td th figure".split())

_TOKEN = re.compile(
    rf"<!--.*?(?:-->|\Z)|<(?P<raw>{_RAW})\b(?:[^>\"']|\"[^\"]*\"|'[^']*')*+>.*?(?:</(?P=raw)\s*>|\Z)|<(?P<end>/?)(?P<name>[a-zA-Z][^\s/>]*)(?P<rest>(?:[^>\"']|\"[^\"]*\"|'[^']*')*+)>|<[!?/][^>]*>",
    re.S | re.I,
)
_ATTR = re.compile(r"(?:^|\s)(class|id|role)\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s\"'>]+)", re.I)
_PARTS = re.compile(r"[a-z0-9]+")


@dataclass(slots=True)
class Element:
    name: str
    start: int
    dropped: bool
    in_root: bool
    vague: bool = False
    end: int = -1
    blocks: list[int] = field(default_factory=list)


def _named(name: str, rest: str) -> tuple[bool, bool]:
    """Whether the attributes say that the element isn't content, and whether they only hint at it."""
    if name in ("html", "body", "article", "main") or name[0] == "h" and name[1:].isdigit():
        return name == "article" and any(k.lower() == "class" and "comment" in v.lower() for k, v in _ATTR.findall(rest)), False
    words = {x for _, value in _ATTR.findall(rest) for x in _PARTS.findall(value.lower())}
    return not _NAMES.isdisjoint(words), not _VAGUE.isdisjoint(words)


def _without_vague(blocks: list[tuple[str, list[Element]]], elements: list[Element]) -> list[tuple[str, list[Element]]]:
    """The blocks without those of elements whose name hints at no content, but for one that holds most of the text."""
    total = sum(len(t) for t, _ in blocks)
    dead = {k for e in elements if e.vague and 2 * sum(len(blocks[k][0]) for k in e.blocks) <= total for k in e.blocks}
    if not dead:
        return blocks
    place = {k: n for n, k in enumerate(k for k in range(len(blocks)) if k not in dead)}
    for e in elements:
        e.blocks = [place[k] for k in e.blocks if k in place]
    return [b for k, b in enumerate(blocks) if k in place]


def parse(page: str) -> tuple[list[tuple[str, list[Element]]], list[Element]]:
    """Text blocks that are content by markup, with their elements, and all block-level elements."""
    has = {"article": re.search(r"<article\b", page, re.I) is not None}
    root = "article" if has["article"] else "main" if re.search(r"<main\b|role\s*=\s*[\"']?main\b", page, re.I) else "body" if re.search(r"<body\b", page, re.I) else ""
    stack: list[Element] = []
    elements: list[Element] = []
    blocks: list[tuple[str, list[Element]]] = []
    text: list[str] = []

    def flush() -> None:
        if text:
            joined = " ".join("".join(text).split())
            text.clear()
            if joined:
                own = [e for e in stack if e.name in _BLOCK]
                for e in own:
                    e.blocks.append(len(blocks))
                blocks.append((joined, own))

    def close(k: int, at: int) -> None:
        while len(stack) > k:
            stack.pop().end = at

    at = 0
    for m in _TOKEN.finditer(page):
        if m.start() > at and (stack[-1].in_root and not stack[-1].dropped if stack else not root):
            text.append(html_lib.unescape(page[at : m.start()]))
        at = m.end()
        name = m["name"]
        if name is None:
            continue
        name = name.lower()
        if name == "br":
            text.append(" ")
            continue
        block = name in _BLOCK
        if block or name in ("td", "th"):
            flush()
        if m["end"]:
            for k in range(len(stack) - 1, -1, -1):
                if stack[k].name == name:
                    close(k, m.end())
                    break
            continue
        if name in _VOID:
            continue
        if block:
            shut = _CLOSES.get(name, frozenset()) | ({"p"} if name != "p" else frozenset())
            for k in range(len(stack) - 1, -1, -1):
                if stack[k].name in shut:
                    close(k, m.start())
                    break
                if stack[k].name in _SCOPE:
                    break
        if m["rest"].rstrip().endswith("/") and not block:
            continue
        above = stack[-1] if stack else None
        is_root = name == root or root == "main" and "main" in m["rest"] and "role" in m["rest"].lower()
        told, hinted = _named(name, m["rest"])
        dropped = (above is not None and above.dropped) or name in _DROP or told or hinted and not block
        e = Element(name, m.start(), dropped, not root or is_root or above is not None and above.in_root, hinted and block)
        stack.append(e)
        if block:
            elements.append(e)
    if at < len(page) and (stack[-1].in_root and not stack[-1].dropped if stack else not root):
        text.append(html_lib.unescape(page[at:]))
    flush()
    close(0, len(page))
    return _without_vague(blocks, elements), elements


def _candidates(page: str) -> tuple[list[tuple[str, list[Element]]], list[tuple[Element, int, bool]]]:
    """The content blocks, and (element, subtree hash, whether deleting it would change the text)."""
    blocks, elements = parse(page)
    marked = any(e.name in ("article", "main") and not e.dropped for e in elements)
    total = sum(len(t) for t, _ in blocks)
    out = []
    for e in elements:
        if e.name in ("html", "head", "body", "article", "main") or marked and e.in_root and e.name in _TEXT_BLOCK:
            continue
        if 2 * sum(len(blocks[k][0]) for k in e.blocks) > total:
            continue
        out.append((e, xxhash.xxh64_intdigest(" ".join(page[e.start : e.end].split())) - (1 << 63), bool(e.blocks)))
    return blocks, out


def subtrees(pages: DataFrame) -> DataFrame:
    """host, page (a hash of its text by markup), key (of its html), subtree, matters: the distinct subtrees of pages."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in W.slices(batch, "html"):
                rows = []
                for host, key, page in zip(*(part.column(c).to_pylist() for c in ("host", "key", "html")), strict=True):
                    blocks, found = _candidates(page or "")
                    sig = xxhash.xxh64_intdigest("\n".join(t for t, _ in blocks)) - (1 << 63)
                    rows += [(host, key, sig, *x) for x in {h: m for _, h, m in sorted(found, key=lambda x: x[2])}.items()]
                cols = list(zip(*rows, strict=True)) or [[]] * 5
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.string(), pa.int64(), pa.int64(), pa.int64(), pa.bool_()), strict=True)], ["host", "key", "page", "subtree", "matters"])

    return pages.mapInArrow(run, "host string, key long, page long, subtree long, matters boolean")


def extract(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", min_pages: int = MIN_PAGES, min_share: float = MIN_SHARE) -> DataFrame:
    """page_id, url, text, n_chars, n_template (template subtrees on the page) and n_deleted (those that held text which
    its markup doesn't tell from content) of every page."""
    host = F.coalesce(F.lower(F.regexp_extract(col(url_col), r"^[^/]*//([^/?#]*)", 1)), F.lit(""))
    base = pages.select(col(id_col).alias("page_id"), col(url_col).alias("url"), col(html_col).alias("html"), host.alias("host"), F.xxhash64(col(html_col)).alias("key"))
    found = keep(subtrees(base.select("host", "key", "html")))
    many = found.groupBy("host", "subtree", "page").agg(F.lit(1).alias("one")).groupBy("host", "subtree").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= min_pages)
    sites = found.groupBy("host", "page").agg(F.lit(1).alias("one")).groupBy("host").agg(F.count(F.lit(1)).alias("pages"))
    template = many.join(sites, "host").where(F.col("n") >= min_share * F.col("pages")).select("host", "subtree")
    # of all template subtrees only those that hold text not yet dropped have to be deleted from a page
    hits = found.groupBy("host", "key", "subtree").agg(F.max("matters").alias("matters")).join(template, ["host", "subtree"])
    hits = keep(hits.groupBy("host", "key").agg(F.collect_set(F.when(F.col("matters"), F.col("subtree"))).alias("gone"), F.count(F.lit(1)).alias("n_template")))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in W.slices(batch, "html"):
                texts, gone_n = [], []
                for page, gone in zip(part.column("html").to_pylist(), part.column("gone").to_pylist(), strict=True):
                    if gone:
                        blocks, found = _candidates(page or "")
                        dead = {k for e, h, _ in found if h in set(gone) for k in e.blocks}
                        blocks = [b for k, b in enumerate(blocks) if k not in dead]
                    else:
                        blocks, _ = parse(page or "")
                    texts.append(" ".join(t for t, _ in blocks))
                    gone_n.append(len(gone or ()))
                cols = [part.column("page_id"), part.column("url"), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64()), part.column("n_template").fill_null(0), pa.array(gone_n, pa.int64())]
                yield pa.RecordBatch.from_arrays(cols, ["page_id", "url", "text", "n_chars", "n_template", "n_deleted"])

    joined = base.join(beside(hits), ["host", "key"], "left")
    return joined.select("page_id", "url", "html", "gone", "n_template").mapInArrow(run, f"page_id {dict(base.dtypes)['page_id']}, url string, text string, n_chars long, n_template long, n_deleted long")


def op1_template_removal(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(spark.read.parquet(f"{sf_dir}/pages.parquet"))
