"""HTML extraction with a count of repeated token runs per host (operator 9).

A tolerant tokenizer turns a page into blocks and tells each block's place: `drop` (inside elements, or
classes and roles, that mark menus, headers, footers, sidebars, notices, adverts, forms, comments, scripts or styles),
`article` (inside article or main elements) or `open` (undecided). A page with an article keeps its article blocks.
On other pages the open blocks decide by repetition on their host:

* the open blocks of each page form a token stream; each run of `depth` tokens is a row (host, prefix,
  page, place). Nothing is sorted, and the runs stand in for a suffix array;
* a prefix that at least two pages with different addresses share is a repeated substring of at least `depth` tokens; its
  places are covered. A count of least and greatest page per prefix finds them with one aggregate that combines before
  the shuffle, so a menu that stands on a third of all pages is one row per task;
* covered tokens go; blocks keep their uncovered runs. Pages that are whole copies of each other (equal open token
  streams) count as one page, or an article would be its copy's boilerplate.

Character references are decoded, white space in a block becomes one space, blocks are trimmed and joined by one line
break. Nothing is cut off.

Edge cases: null or empty html, or a page without content, gives the empty text; unclosed elements end with the page or
their parent; repeated rows give repeated rows; a null url is a host of its own; further columns are ignored.
"""

from __future__ import annotations

import html as references
import re

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import per_text, ship, table

DEPTH = 6

# Element names by their part in a page.
RAW = {"script", "style", "noscript", "template", "iframe", "svg", "object", "textarea", "title", "canvas", "math", "xmp", "noembed", "noframes"}
DROPPED = {"nav", "footer", "aside", "form", "head", "menu", "dialog", "select", "button", "fieldset"} | RAW
ANCHORS = {"article", "main"}
INLINE = set("a abbr acronym b bdi bdo big cite code data del dfn em font i img ins kbd mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split())
VOID = set("area base br col embed hr img input link meta param source track wbr".split())
CLOSED_BY = {"p": set("p div ul ol dl table section article aside nav header footer form h1 h2 h3 h4 h5 h6 hr pre blockquote main address fieldset figure li".split()), "li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr"}, "td": {"td", "th", "tr"}, "th": {"td", "th", "tr"}, "option": {"option"}}
BOILERPLATE = re.compile(
    r"(?:^|[\s_-])(?:ads?|adverts?|advertisements?|advertising|sponsor(?:ed|s)?|promo(?:tion|ted|s)?|banners?|cookies?|consent|gdpr|notices?|notifications?|alerts?|popups?|modals?|overlays?|sidebars?|side|rail|widgets?|nav|navbar|navigation|menus?|breadcrumbs?|pagination|pager|toolbar|topbar|masthead|site-?header|page-?header|header|footer|foot|copyright|legal|comments?|comment-?list|respon[ds]e?s?|repl(?:y|ies)|discussion|disqus|share|sharing|social|related|recommended|newsletter|subscribe|subscription|signup|login|search|skip|tags|tagcloud|hidden|print-?only)(?:$|[\s_-])",
    re.I,
)
HEADS = re.compile(r"(?:page-?)?header", re.I)  # inside an article: its own head, not the site's
ROLES = {"navigation", "banner", "contentinfo", "complementary", "search", "form", "dialog", "alert", "menu", "menubar"}
_PIECE = re.compile(r"<!--.*?(?:-->|$)|<!\[CDATA\[(.*?)\]\]>|<[!?][^>]*>?|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)>|([^<]+)|(<)", re.S)
_ATTRIBUTE = re.compile(r"(class|id|role|hidden|aria-hidden|style)\b(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+)))?", re.I)


def _marked(name: str, attributes: str, anchored: bool) -> bool:
    if name in ("html", "body"):
        return False
    for m in _ATTRIBUTE.finditer(attributes) if attributes.strip() else ():
        key, value = m[1].lower(), m[2] or m[3] or m[4] or ""
        if key in ("class", "id") and BOILERPLATE.search(HEADS.sub("", value) if anchored else value) or key == "role" and value.lower() in ROLES or key == "hidden" or key == "aria-hidden" and value == "true" or key == "style" and re.search(r"display\s*:\s*none", value):
            return True
    return False


def blocks(page: str | None) -> list[tuple[str, str]]:
    """(place, text) of each block with text, in page order."""
    out: list[tuple[str, str]] = []
    stack: list[tuple[str, bool, bool]] = []  # name, dropped, in an article
    words: list[str] = []

    def close_block() -> None:
        if words:
            text = " ".join(references.unescape("".join(words)).split())
            words.clear()
            if text:
                dropped, anchored = (stack[-1][1], stack[-1][2]) if stack else (False, False)
                out.append(("drop" if dropped else "article" if anchored else "open", text))

    page = page or ""
    at, n = 0, len(page)
    lower = None
    while at < n:
        m = _PIECE.match(page, at)
        if not m:
            at += 1
            continue
        at = m.end()
        if m[5] or m[6] or m[1]:
            words.append(m[5] or m[6] and "&lt;" or references.escape(m[1]))
            continue
        if not m[3]:
            continue
        name = m[3].lower()
        if m[2]:
            if name not in INLINE or any(s[0] == name and s[1] for s in stack):
                close_block()
            for i in range(len(stack) - 1, -1, -1):
                if stack[i][0] == name:
                    if name not in INLINE:
                        close_block()
                    del stack[i:]
                    break
                if name in INLINE and stack[i][0] not in INLINE:
                    break
            continue
        if name in VOID:
            if name not in INLINE:
                close_block()
            continue
        if name not in INLINE:
            close_block()
            while stack and stack[-1][0] in INLINE and any(name in CLOSED_BY.get(s[0], ()) for s in stack[-6:]):
                stack.pop()
            while stack and name in CLOSED_BY.get(stack[-1][0], ()):
                stack.pop()
        dropped, anchored = (stack[-1][1], stack[-1][2]) if stack else (False, False)
        own = name in DROPPED or name == "header" and not anchored or _marked(name, m[4], anchored or name in ANCHORS)
        if own and not dropped:
            close_block()
        if m[4].endswith("/"):
            continue
        stack.append((name, dropped or own, anchored or name in ANCHORS))
        if name in RAW:
            lower = page.lower() if lower is None else lower
            end = lower.find(f"</{name}", at)
            at = n if end < 0 else end
    close_block()
    return out


def _decide(html: str | None) -> tuple[str | None, list[str]]:
    """(text, []) if the page's structure decides, else (None, open blocks)."""
    found = blocks(html)
    kept = [t for place, t in found if place == "article"]
    if kept:
        return "\n".join(kept), []
    return None, [t for place, t in found if place == "open"]


def parsed(pages: DataFrame) -> DataFrame:
    """page_id, url, host, text (null if undecided), open ARRAY<STRING>."""

    def run(texts):
        got = [_decide(h) for h in texts]
        return [[g[0] for g in got], [g[1] for g in got]]

    rows = per_text(pages.select("page_id", "url", "html"), run, "text string, open array<string>", "html")
    host = F.regexp_extract(F.coalesce("url", F.lit("")), r"^(?:[a-zA-Z][a-zA-Z0-9+.-]*:)?//([^/?#]*)", 1)
    return rows.select("page_id", "url", host.alias("host"), "text", "open")


def covered(undecided: DataFrame, depth: int = DEPTH) -> DataFrame:
    """host, stream (hash of a page's open tokens) -> places ARRAY<INT>: where a repeated substring of the host begins."""
    tokens = F.split(F.array_join("open", " "), " ")
    streams = undecided.select("host", tokens.alias("t")).withColumn("stream", F.xxhash64(F.array_join("t", " "))).dropDuplicates(["host", "stream"])
    suffixes = streams.where(F.size("t") >= depth).select("host", "stream", F.posexplode(F.transform(F.sequence(F.lit(1), F.size("t") - (depth - 1)), lambda i: F.xxhash64(F.slice("t", i, F.lit(depth))))).alias("place", "prefix"))
    shared = suffixes.groupBy("host", "prefix").agg(F.min("stream").alias("lo"), F.max("stream").alias("hi")).where("lo != hi").select("host", "prefix")
    return suffixes.join(shared, ["host", "prefix"]).groupBy("host", "stream").agg(F.collect_list("place").alias("places"))


def extract(pages: DataFrame, depth: int = DEPTH) -> DataFrame:
    """page_id, url, text."""
    rows = parsed(pages)
    undecided = rows.where("text is null and size(open) > 0")
    stream = F.xxhash64(F.array_join(F.split(F.array_join("open", " "), " "), " "))
    marked = undecided.withColumn("stream", stream).join(covered(undecided, depth), ["host", "stream"], "left")

    ship(pages.sparkSession)

    def run(batches):
        for pdf in batches:
            out = []
            for open_, places in zip(pdf["open"], pdf["places"]):
                gone = {p + j for p in (places if places is not None else ()) for j in range(depth)}
                kept, at = [], 0
                for block in open_:
                    words = block.split(" ")
                    left = [w for j, w in enumerate(words) if at + j not in gone]
                    at += len(words)
                    if left:
                        kept.append(" ".join(left))
                out.append("\n".join(kept))
            yield pd.DataFrame({"page_id": pdf["page_id"].astype("Int64"), "url": pdf["url"], "text": out})

    unique = marked.select("page_id", "url", "open", "places").mapInPandas(run, "page_id bigint, url string, text string")
    return rows.where("text is not null or size(open) = 0").select("page_id", "url", F.coalesce("text", F.lit("")).alias("text")).unionByName(unique)


def op9_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages")).select("page_id", "url", "text", F.length("text").cast("long").alias("n_chars"))
