"""Main text of web pages: site templates are element subtrees that recur across a host's pages.

A first pass hashes every element's subtree twice, with its words (tag, text and inner elements)
and as a skeleton (tags, class and id words), and counts, for each host, the different pages that
hold it; pages of a host that are copies of each other count once, so a copied article is no
template. A second pass drops subtrees that recur on many pages of the host; then, as a last
resort, elements that are never article text by name or class (menus, forms, scripts, ...), and
writes what remains of the article block by block. Paragraph-like elements inside an article are
never taken for templates, nor are skeletons of a page's core: a passage that many articles quote
stays.
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from phraselens.llm.workspace import Workspace, small

#: Element names and class words.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = ("script", "style", "noscript", "template", "svg", "iframe", "textarea", "title", "object", "canvas", "math")
DROPPED = frozenset("head nav footer aside form button select menu dialog datalist audio video".split())
BLOCKS = frozenset(
    "address article aside blockquote body caption center dd details dialog div dl dt fieldset figcaption figure footer form "
    "h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split()
)
CONTENT = frozenset("article main p h1 h2 h3 h4 h5 h6 li blockquote pre dd dt td th figcaption b i em strong a span code sup sub q cite u small mark time abbr".split())
NOISE = frozenset(
    "ad ads adv advert adverts advertisement advertising sponsor sponsored promo banner sidebar menu navbar nav navigation breadcrumb breadcrumbs "
    "footer cookie cookies consent notice gdpr newsletter subscribe signup login comment comments respond replies disqus share sharing social "
    "related recommended widget popup modal overlay pagination pager toolbar skip masthead topbar".split()
)
NOISE_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar".split())
_ENDS_P = BLOCKS - {"html", "body", "caption", "tbody", "td", "tfoot", "th", "thead", "tr"}
#: What an element's start closes, up to which other element.
_ENDS = {
    "li": ({"li"}, {"ul", "ol", "menu"}), "dt": ({"dt", "dd"}, {"dl"}), "dd": ({"dt", "dd"}, {"dl"}), "option": ({"option"}, {"select"}),
    "tr": ({"tr", "td", "th"}, {"table"}), "td": ({"td", "th"}, {"tr", "table"}), "th": ({"td", "th"}, {"tr", "table"}),
}

_TOKEN = re.compile(
    r"<!--.*?(?:-->|\Z)|<(" + "|".join(RAW) + r")(?=[\s/>])[^>]*>.*?(?:</\1\s*>|\Z)|<[!?][^>]*>"
    r"|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']++|\"[^\"]*+\"|'[^']*+')*+)>|<(/?)([a-zA-Z][^\s/>]*)([^>]*)>",
    re.S | re.I,
)
_ATTR = re.compile(r"""\b(class|id|role|aria-label|hidden)\s*=\s*("[^"]*"|'[^']*'|[^\s>]+)""", re.I)
_SPLIT = re.compile(r"[^a-z0-9]+")


def events(page: str) -> Iterator[tuple[str, str, str]]:
    """("open", tag, attributes), ("close", tag, ""), ("text", words, ""), properly nested."""
    stack: list[str] = []

    def close_to(at: int):
        while len(stack) > at:
            yield "close", stack.pop(), ""

    last = 0
    for m in _TOKEN.finditer(page):
        if m.start() > last:
            yield "text", html.unescape(page[last : m.start()]), ""
        last = m.end()
        tag = m[3] or m[6]
        if not tag:
            continue
        tag, attrs = tag.lower(), m[4] or m[7] or ""
        if m[2] or m[5]:
            if tag == "p" and "p" not in stack or tag in VOID:
                if tag == "br":
                    yield "text", " ", ""
                continue
            if tag in stack:
                yield from close_to(len(stack) - 1 - stack[::-1].index(tag))
            continue
        if tag in _ENDS_P and "p" in stack:
            yield from close_to(len(stack) - 1 - stack[::-1].index("p"))
        if tag in _ENDS:
            ends, bound = _ENDS[tag]
            at = len(stack)
            for i in range(len(stack) - 1, -1, -1):
                if stack[i] in bound:
                    break
                if stack[i] in ends:
                    at = i
            yield from close_to(at)
        if tag == "br":
            yield "text", " ", ""
        elif tag == "hr":
            yield "open", "hr", ""
            yield "close", "hr", ""
        elif tag not in VOID:
            stack.append(tag)
            yield "open", tag, attrs
    if last < len(page):
        yield "text", html.unescape(page[last:]), ""
    yield from close_to(0)


def is_noise(tag: str, attrs: str, inside: bool) -> bool:
    """Whether an element by its name, class, id or role is no article text."""
    if tag in DROPPED or tag == "header" and not inside:
        return True
    if attrs and tag not in ("html", "body", "article", "main"):
        for name, value in _ATTR.findall(attrs):
            name, value = name.lower(), value.strip("\"'").lower()
            if name in ("class", "id") and not NOISE.isdisjoint(_SPLIT.split(value)) or name == "role" and value in NOISE_ROLES:
                return True
    elif attrs and tag == "article":
        return any(n.lower() in ("class", "id") and not {"comment", "comments", "reply"}.isdisjoint(_SPLIT.split(v.lower())) for n, v in _ATTR.findall(attrs))
    return False


@dataclass(slots=True)
class Node:
    """One element: its subtree's hash with all words, its skeleton's hash (tags, class and id words,
    no text), characters of text, and what it may be a template by."""

    tag: str
    parent: int
    inside: bool
    parts: list
    frame: list
    chars: int = 0
    words: int = 0
    skeleton: int = 0
    by_words: bool = False
    by_skeleton: bool = False


def subtrees(page: str) -> list[Node]:
    """Every element of a page in the order of their start.

    A subtree with words may be a template wherever it recurs, but for paragraph-like elements of
    an article. A skeleton may be one only outside the page's core, the deepest element with half
    of the page's text or more: what surrounds the text keeps its shape from page to page, while
    its words may change.
    """
    nodes: list[Node] = []
    open_: list[int] = []
    article = 0
    for kind, tag, attrs in events(page):
        if kind == "open":
            article += tag in ("article", "main")
            marks = sorted(w for _, v in _ATTR.findall(attrs) for w in _SPLIT.split(v.lower()) if w and not w.isdigit()) if attrs else ()
            nodes.append(Node(tag, open_[-1] if open_ else -1, article > 0, [], [f"{tag} {' '.join(marks)}"]))
            open_.append(len(nodes) - 1)
        elif kind == "text":
            if open_ and not tag.isspace():
                here = nodes[open_[-1]]
                text = " ".join(tag.split())
                here.parts.append(text)
                here.chars += len(text)
        else:
            at = nodes[open_.pop()]
            article -= at.tag in ("article", "main")
            if at.parts:
                at.words = xxhash.xxh3_64_intdigest(f"{at.tag}\0" + "\0".join(at.parts)) - (1 << 63)
                at.skeleton = xxhash.xxh3_64_intdigest("\1".join(at.frame), 1) - (1 << 63)
                at.by_words = not (at.inside and at.tag in CONTENT) and at.tag not in _WHOLE
                if at.parent >= 0:
                    above = nodes[at.parent]
                    above.parts.append(f"<{at.words:x}>")
                    above.chars += at.chars
                    if above.frame[-1] != (own := f"{at.skeleton:x}"):  # a run of like elements counts once
                        above.frame.append(own)
    core, total = -1, sum(x.chars for x in nodes if x.parent < 0)
    for i, x in enumerate(nodes):
        if x.parent == core and x.chars and 2 * x.chars >= total:
            core = i
    ring = set()
    at = core
    while at >= 0:
        ring.add(at)
        at = nodes[at].parent
    within = [False] * len(nodes)
    for i, x in enumerate(nodes):
        within[i] = i == core or x.parent >= 0 and within[x.parent]
        x.by_skeleton = core > 0 and not within[i] and i not in ring and x.chars > 0 and x.tag not in CONTENT and x.tag not in _WHOLE
    return nodes


#: Elements that are a page's whole, or its article's.
_WHOLE = frozenset(("html", "body", "article", "main"))


def main_text(page: str, templates: frozenset[int] = frozenset(), lists: bool = True) -> str:
    """Blocks of the article, one on a line; without an article or main element, of the body.

    Subtrees among the ``templates`` go first. The lists of element names and class words are the
    last resort, for what a host does not repeat often enough; without ``lists`` they are not
    looked at, nor are article and main elements, and what is left of the body is the text.
    """
    dropped = frozenset(i for i, x in enumerate(subtrees(page)) if x.by_words and x.words in templates or x.by_skeleton and x.skeleton in templates) if templates else frozenset()
    found: dict[str, list[str]] = {"article": [], "main": [], "body": []}
    now: list[str] = []
    seen = {"article": False, "main": False}
    inside = {"article": 0, "main": 0}
    skip = 0
    skips: list[bool] = []
    count = 0

    def flush():
        nonlocal now
        block = " ".join("".join(now).split())
        now = []
        if block:
            found["body"].append(block)
            for k in ("article", "main"):
                if inside[k]:
                    found[k].append(block)

    for kind, tag, attrs in events(page):
        if kind == "text":
            if not skip:
                now.append(tag)
            continue
        if tag in BLOCKS:
            flush()
        if kind == "open":
            bad = count in dropped or tag == "head" or lists and is_noise(tag, attrs, bool(inside["article"] or inside["main"]))
            count += 1
            skips.append(bad)
            skip += bad
            if tag in inside and not skip:
                inside[tag] += 1
                seen[tag] = True
        else:
            if tag in inside and not skip:
                inside[tag] -= 1
            skip -= skips.pop()
    flush()
    return "\n".join(found["article"] if lists and seen["article"] else found["main"] if lists and seen["main"] else found["body"])


def _with_host(pages: DataFrame, url_col: str, html_col: str, keep: list[str]) -> DataFrame:
    host = F.lower(F.coalesce(F.regexp_extract(F.col(url_col), r"^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)", 1), F.lit("")))
    return pages.select(host.alias("host"), F.coalesce(F.col(html_col), F.lit("")).alias("html"), *(F.col(k).alias(f"k{i}") for i, k in enumerate(keep)))


def host_templates(pages: DataFrame, work: Workspace, url_col: str = "url", html_col: str = "html", min_pages: int = 3, many_pages: int = 8, min_share: float = 0.05) -> DataFrame:
    """(host, pages, templates array<long>): subtrees and skeletons that recur across a host.

    One recurs if it is on ``min_share`` of the host's different pages and on ``many_pages`` of
    them; a host with fewer than twice as many pages needs half of its pages, and ``min_pages``. So
    a sidebar of one section of a large site counts, and a small site has templates as well. Pages
    with the same text throughout are one page. Only counts are shuffled, and a host's list holds
    no more entries than some twenty pages have elements.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            hosts, pages_, hashes = [], [], []
            for h, x in zip(batch.column(0).to_pylist(), batch.column(1)):
                every = subtrees(x.as_py())
                whole = xxhash.xxh3_64_intdigest("\0".join(p for y in every if y.parent < 0 for p in y.parts)) - (1 << 63)
                mine = {y.words for y in every if y.by_words and y.words} | {y.skeleton for y in every if y.by_skeleton} | {0}
                hosts += [h] * len(mine)
                pages_ += [whole] * len(mine)
                hashes += mine
            yield pa.RecordBatch.from_arrays([pa.array(hosts, pa.string()), pa.array(pages_, pa.int64()), pa.array(hashes, pa.int64())], ["host", "page", "hash"])

    rows = _with_host(pages, url_col, html_col, []).mapInArrow(run, "host string, page long, hash long")
    counts = rows.groupBy("host", "hash", "page").agg(F.lit(1).alias("one")).groupBy("host", "hash").agg(F.count("*").alias("n"))
    counts = work.cut(counts.where(f"n >= {min_pages}"), "counts")
    sizes = counts.where("hash = 0").select("host", F.col("n").alias("pages"))
    shared = counts.where("hash <> 0").join(sizes, "host").where(f"n >= least(pages / 2, greatest({many_pages}, {min_share} * pages))")
    return shared.groupBy("host").agg(F.max("pages").alias("pages"), F.collect_set("hash").alias("templates"))


def extract_main_text(pages: DataFrame, keep: tuple[str, ...] = ("page_id", "url"), url_col: str = "url", html_col: str = "html", min_pages: int = 3, many_pages: int = 8, min_share: float = 0.05, broadcast_hosts: int = 20_000, lists: bool = True) -> DataFrame:
    """The columns of ``keep`` and text, one row per row of pages.

    Null and empty pages, and pages without text, have an empty text. A page without a host
    belongs to the host ''. Repeated rows get equal texts; an empty table gives no rows. The
    templates are broadcast if at most broadcast_hosts hosts have any and they are small, and
    joined otherwise. ``lists=False`` leaves everything to the templates.
    """
    work = Workspace(pages.sparkSession, "templates")
    templates = work.cut(host_templates(pages, work, url_col, html_col, min_pages, many_pages, min_share), "hosts")
    kept = list(keep)
    joined = _with_host(pages, url_col, html_col, kept).join(small(templates, broadcast_hosts), "host", "left")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict = {}
        for batch in batches:
            texts = []
            for host, page, marks in zip(batch.column(0).to_pylist(), batch.column(1), batch.column(2)):
                if host not in known:
                    if len(known) > 1000:
                        known.clear()
                    known[host] = frozenset(marks.as_py() or ())
                texts.append(main_text(page.as_py(), known[host], lists))
            yield pa.RecordBatch.from_arrays([*batch.columns[3:], pa.array(texts, pa.string())], [*(f"k{i}" for i in range(len(kept))), "text"])

    schema = ", ".join(f"k{i} {pages.schema[k].dataType.simpleString()}" for i, k in enumerate(kept)) + ", text string"
    found = joined.select("host", "html", "templates", *(f"k{i}" for i in range(len(kept)))).mapInArrow(run, schema)
    return found.select(*(F.col(f"k{i}").alias(k) for i, k in enumerate(kept)), "text")
