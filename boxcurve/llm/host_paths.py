"""Main text of web pages by consensus paths of each host.

1. Every page is parsed; each container (article, main, section, div, td, body) gets the
   characters of running text under it, less twice those of links and of boilerplate
   (navigation, headers, footers, asides, forms, and classes that name such parts).
2. Containers vote, with that score, for their generalised path (tags and classes from the
   root, digits as N) on their host; votes are summed in Spark and the best path wins, the
   deeper one on ties.
3. Pages are extracted again from the containers on the winning path; a page without it uses
   its own best container.

Nulls: null html is empty and gives an empty text; a null url or a url without a host
votes under the host ''; a null id keeps its row.  Ties go to the deeper, then the smaller path.  Repeated rows
each get a row, and vote once each; very long pages are read whole.  Other columns are ignored, whatever their names; an empty
table gives no rows.
"""

from __future__ import annotations

import html as entities
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textkit as tk
from .scratch import Scratch

#: Fixed word lists.
RAW = {"script", "style", "noscript", "template", "iframe", "svg", "textarea", "title", "xmp", "noembed", "noframes"}
DROPPED = {"nav", "header", "footer", "aside", "form", "button", "select", "input", "menu", "dialog", "object", "head"}
VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "param", "source", "track", "wbr"}
INLINE = {"a", "abbr", "b", "bdi", "bdo", "big", "cite", "code", "data", "del", "dfn", "em", "font", "i", "ins", "kbd", "label", "mark", "q", "s", "samp", "small", "span", "strike", "strong", "sub", "sup", "time", "tt", "u", "var"}
CONTAINERS = {"article", "main", "section", "div", "td", "body"}
CLOSED_BY_BLOCK = {"p", "h1", "h2", "h3", "h4", "h5", "h6"}
BAD_NAME = re.compile(
    r"(?:^|[-_ ])(?:ads?|advert\w*|banner|breadcrumbs?|comments?|cookies?|consent|disqus|footer|header|login|masthead|menu|modal|nav\w*|newsletter|notice|pager|pagination|popup|promo\w*|related|replies|share|sharing|sidebar|side|signup|skip|social|sponsor\w*|subscribe|toolbar|widget)(?:$|[-_ \d])",
    re.I,
)
BAD_ROLE = {"navigation", "banner", "contentinfo", "complementary", "search", "dialog", "alert", "form", "menu", "menubar"}

_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)(>|\Z)|<(/?)([a-zA-Z][^\s/>]*)([^>]*)(>|\Z)", re.S)
_ATTRIBUTE = re.compile(r"\b(class|id|role|hidden|aria-hidden)\s*(?:=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+)))?", re.I)
_HOST = re.compile(r"^[a-z][a-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]*)", re.I)


class Node:
    __slots__ = ("bad", "path", "tag")

    def __init__(self, tag: str, path: str, bad: bool):
        self.tag, self.path, self.bad = tag, path, bad


def host_of(url: str | None) -> str:
    m = _HOST.match(url or "")
    return m[1].lower() if m else ""


def _looks(tag: str, attributes: str) -> tuple[str, bool]:
    """The generalised step of a path and whether the element is boilerplate by itself."""
    got = {m[1].lower(): next((x for x in m.groups()[1:] if x is not None), "") for m in _ATTRIBUTE.finditer(attributes)} if attributes.strip() else {}
    names = sorted({re.sub(r"\d+", "N", c) for c in got.get("class", "").split()})
    bad = tag in DROPPED or "hidden" in got or got.get("aria-hidden") == "true" or got.get("role", "").lower() in BAD_ROLE
    if not bad and tag not in ("html", "body", "article", "main"):
        bad = any(BAD_NAME.search(x) for x in (*got.get("class", "").split(), got.get("id", "")) if x)
    elif not bad and tag == "article":  # a reader's comment may be an article
        bad = any(re.search(r"(?:^|[-_ ])(?:comments?|replies|reply)(?:$|[-_ \d])", x, re.I) for x in (*got.get("class", "").split(), got.get("id", "")) if x)
    return ".".join([tag, *names]), bad


def blocks(source: str) -> Iterator[tuple[str, bool, int, tuple[tuple[str, str], ...]]]:
    """Blocks in page order: text, boilerplate or not, characters in links, containers (tag, path) from the root."""
    stack: list[Node] = []
    containers: tuple[tuple[str, str], ...] = ()
    parts: list[str] = []
    link, linked, at = 0, 0, 0

    def bad() -> bool:
        return bool(stack) and stack[-1].bad

    def flush():
        nonlocal parts, linked
        text = " ".join(entities.unescape("".join(parts)).split())
        out = (text, bad(), linked, containers) if text else None
        parts, linked = [], 0
        return out

    def add(text: str) -> None:
        nonlocal linked
        if text:
            parts.append(text)
            if link:
                linked += len(text.strip())

    def refresh():
        nonlocal containers
        containers = tuple((n.tag, n.path) for n in stack if n.tag in CONTAINERS)

    end = len(source)
    while at < end:
        m = _TOKEN.search(source, at)
        if not m:
            add(source[at:])
            break
        add(source[at : m.start()])
        at = m.end()
        slash, name, attributes, close = (m[1], m[2], m[3], m[4]) if m[2] else (m[5], m[6], m[7], m[8])
        if not name:
            if m[0].startswith("<![CDATA["):
                add(m[0][9:].removesuffix("]]>").replace("&", "&amp;"))
            continue
        if not close:  # a tag that the end of the page cuts
            break
        tag = name.lower()
        if tag in INLINE:
            if tag == "a":
                link = 0 if slash else 1
            continue
        if tag in ("br", "wbr", "img"):
            if tag == "br":
                parts.append(" ")
            continue
        if (block := flush()) is not None:
            yield block
        if tag in RAW:
            if not slash:
                stop = re.compile(rf"</{tag}(?=[\s/>]|\Z)", re.I).search(source, at)
                at = end if not stop else stop.start()
            continue
        if slash:
            for k in range(len(stack) - 1, -1, -1):
                if stack[k].tag == tag:
                    del stack[k:]
                    refresh()
                    break
            link = 0
            continue
        if stack and stack[-1].tag in CLOSED_BY_BLOCK:
            stack.pop()
        if tag in ("li", "dt", "dd", "tr", "td", "th", "option"):
            same = {"dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "td": {"td", "th"}, "th": {"td", "th"}, "tr": {"tr", "td", "th"}}.get(tag, {tag})
            while stack and stack[-1].tag in same:
                stack.pop()
        step, own = _looks(tag, attributes)
        if tag not in VOID and not attributes.rstrip().endswith("/"):
            stack.append(Node(tag, f"{stack[-1].path}/{step}" if stack else step, own or bad()))
            refresh()
    if (block := flush()) is not None:
        yield block


def scores(source: str) -> dict[str, int]:
    """Score of each container path of a page."""
    out: dict[str, int] = {}
    for text, bad, linked, containers in blocks(source):
        value = -2 * len(text) if bad else len(text) - 3 * linked
        for path in {p for _, p in containers}:
            out[path] = out.get(path, 0) + value
    return {p: v for p, v in out.items() if v > 0}


def best_path(found: dict[str, int]) -> str | None:
    return min(found, key=lambda p: (-found[p], -p.count("/"), p), default=None)


def main_text(source: str, path: str | None) -> str:
    """The text under the given path; without it on this page, under the page's own best path."""
    page = list(blocks(source))
    if path is None or not any(p == path for _, bad, _, cs in page if not bad for _, p in cs):
        path = best_path(scores(source))
    good = [x for x in page if not x[1]]
    if path is not None:
        good = [x for x in good if any(p == path for _, p in x[3])]
    return " ".join(x[0] for x in good)


def _voter(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        total: dict[tuple[str, str], int] = {}
        for url, source in zip(batch.column(0), batch.column(1), strict=True):
            host = host_of(url.as_py())
            for path, value in scores(source.as_py() or "").items():
                total[host, path] = total.get((host, path), 0) + value
        yield pa.record_batch([pa.array([h for h, _ in total], pa.string()), pa.array([p for _, p in total], pa.string()), pa.array(list(total.values()), pa.int64())], names=["host", "path", "votes"])


def host_paths(pages: DataFrame, *, url_col: str = "url", html_col: str = "html") -> DataFrame:
    """host, path: the container path that wins each host's vote."""
    votes = pages.select(F.col(url_col).cast("string"), F.col(html_col).cast("string")).mapInArrow(tk.lean(_voter), "host string, path string, votes bigint")
    total = votes.groupBy("host", "path").agg(F.sum("votes").alias("votes"))
    # the best of each host as one aggregate, so that no host's paths meet in one sorted group
    rank = F.struct(F.col("votes"), F.size(F.split("path", "/")).alias("depth"))
    best = total.groupBy("host").agg(F.max(rank).alias("top"))
    return total.join(best, "host").where(rank == F.col("top")).groupBy("host").agg(F.min("path").alias("path"))


_OUT = pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("text", pa.string()), ("n_chars", pa.int64()), ("path", pa.string())])


def _extractor(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for lo in range(0, batch.num_rows, 500):
            part = batch.slice(lo, 500)
            texts = [main_text(s.as_py() or "", p.as_py()) for s, p in zip(part.column(2), part.column(3), strict=True)]
            yield pa.record_batch([part.column(0), part.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64()), part.column(3)], schema=_OUT)


#: Hosts, and bytes of their names and paths, that are broadcast; more are joined with a shuffle of the pages.
MOST_BROADCAST = 200_000
MOST_BROADCAST_BYTES = 32_000_000


def extract_main_text(pages: DataFrame, *, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", salts: int = 32, scratch: Scratch | None = None, most_broadcast: int = MOST_BROADCAST) -> DataFrame:
    """Per page: page_id, url, text, n_chars, path.

    Winning paths go to the pages while their number and bytes (counted) allow; beyond that pages are
    joined by host and salt, as a host may hold any share of them.
    """
    scratch = scratch or Scratch(pages.sparkSession, "hosts")
    rows = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).cast("string").alias("url"), F.col(html_col).cast("string").alias("html"))
    host = F.lower(F.coalesce(F.regexp_extract("url", r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]*)", 1), F.lit("")))
    hosted = rows.withColumn("host", host)
    winners = scratch.keep(host_paths(rows, url_col="url", html_col="html"), "winners")
    held = winners.agg(F.count("*").alias("n"), F.coalesce(F.sum(F.octet_length("host") + F.octet_length("path")), F.lit(0)).alias("bytes")).first()
    if held["n"] <= most_broadcast and held["bytes"] <= MOST_BROADCAST_BYTES:
        named = hosted.join(F.broadcast(winners), "host", "left")
    else:
        salted = hosted.withColumn("salt", F.pmod(F.xxhash64("page_id", "url"), F.lit(salts)).cast("int"))
        named = salted.join(winners.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1)))), ["host", "salt"], "left")
    return named.select("page_id", "url", "html", "path").mapInArrow(tk.lean(_extractor), "page_id bigint, url string, text string, n_chars bigint, path string")
