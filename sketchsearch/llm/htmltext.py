"""Main text of web pages by consensus of each host's container paths.

First pass: on every page the text of paragraphs, headings and other blocks is
credited to their containers (fully to the parent, half to the grandparent, less
the share inside links), and the page votes for the best container's generalised
path: tag names with their classes, digits dropped. Votes are added up by (host,
path) in Spark, with map-side combine, so a host with a third of all pages is a
few rows. Second pass: each page is extracted from the elements on the host's
best-voted path that it has, or from its own best container if it has none.

Menus, headers, footers, sidebars, notices, adverts, forms, comments of readers,
scripts and styles are left out, by tag, role and class words. Character
references are decoded, white space in a block becomes one space, and blocks are
joined by an empty line. Nothing else is dropped or capped.

Nulls and empty pages give an empty text; a null url is a host of its own.
Repeated rows are extracted alike; ties between paths go to the longer, then the
first path in order. Unclosed tags, missing end tags and bad markup are read
leniently. Only page_id, url and html are read.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from html import unescape

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import ship_by_value, written

ship_by_value(__name__)

TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<[!?][^>]*+>|<(/?)([a-zA-Z][^\s/>]*+)((?:[^>\"']++|\"[^\"]*+\"|'[^']*+')*+)>|<(/?)([a-zA-Z][^\s/>]*+)([^>]*+)>", re.S)
ATTRIBUTE = re.compile(r"([a-zA-Z_:][-\w:.]*)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?")
RAW = {"script", "style", "textarea", "title", "noscript", "template", "iframe", "xmp", "noembed", "noframes"}
VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "param", "source", "track", "wbr"}
BLOCK = set("address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr html li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split())
CONTAINER = {"article", "body", "div", "main", "section", "td", "html", "blockquote", "center"}
#: Tags whose start ends an open paragraph.
ENDS_P = BLOCK - {"body", "html", "td", "th", "tr", "tbody", "thead", "tfoot", "caption"}
#: Tags whose start ends an open tag of the same family, and what stops the search for it.
SIBLINGS = {"li": ({"li"}, {"ul", "ol", "menu", "dir"}), "dt": ({"dt", "dd"}, {"dl"}), "dd": ({"dt", "dd"}, {"dl"}), "tr": ({"tr", "td", "th"}, {"table"}), "td": ({"td", "th"}, {"tr", "table"}), "th": ({"td", "th"}, {"tr", "table"}), "option": ({"option"}, {"select"})}
SKIPPED_TAGS = {"nav", "header", "footer", "aside", "form", "script", "style", "menu", "dialog", "noscript", "template", "iframe", "svg", "button", "select", "object", "canvas", "head", "textarea", "title"}
SKIPPED_ROLES = {"navigation", "banner", "contentinfo", "complementary", "search", "dialog", "alert", "alertdialog", "menu", "menubar", "toolbar", "form"}
SKIPPED_WORDS = set(
    "ad ads advert adverts advertisement advertising adsense banner breadcrumb breadcrumbs comment comments commentlist consent cookie cookies cookiebar disclaimer disqus footer footers form gdpr header login masthead menu modal nav navbar navigation navi newsletter notice notices notification overlay pager pagination popup promo promos promoted promotion recommended related replies respond responses search share sharing shoutbox sidebar sidebars signup skip social sponsor sponsored sponsors subscribe subscription teaser toolbar topbar widget widgets".split()
)
KEPT_ALWAYS = {"html", "body", "main", "article"}
WORDS = re.compile(r"[a-z]+")
DIGITS = re.compile(r"\d+")
FROM = "page_id long, url string, text string, n_chars long"


class _Element:
    __slots__ = ("name", "path", "skip")

    def __init__(self, name: str, path: int, skip: bool):
        self.name, self.path, self.skip = name, path, skip


class Paths:
    """The container paths of one page as a tree of steps: a path is a number, so that depth costs no memory."""

    def __init__(self):
        self.parent, self.step, self.length, self.known = [-1], [""], [0], {}

    def below(self, path: int, step: str) -> int:
        key = (path, step)
        if key not in self.known:
            self.known[key] = len(self.parent)
            self.parent.append(path)
            self.step.append(step)
            self.length.append(self.length[path] + 1 + len(step))
        return self.known[key]

    def text(self, path: int) -> str:
        steps = []
        while path > 0:
            steps.append(self.step[path])
            path = self.parent[path]
        return "".join(f">{x}" for x in reversed(steps))

    def at_or_below(self, text: str) -> list[bool]:
        """For each path whether it is the one of this text or lies below it. Parents have smaller numbers."""
        out = [False] * len(self.parent)
        for i in range(len(out)):
            out[i] = (i > 0 and out[self.parent[i]]) or (self.length[i] == len(text) and self.text(i) == text)
        return out


def _attributes(raw: str) -> dict[str, str]:
    return {m[1].lower(): unescape(m[2] or m[3] or m[4] or "") for m in ATTRIBUTE.finditer(raw)} if raw.strip(" /\t\r\n") else {}


def _is_boilerplate(tag: str, attrs: dict[str, str]) -> bool:
    if tag in SKIPPED_TAGS:
        return True
    if not attrs:
        return False
    if "hidden" in attrs or attrs.get("aria-hidden") == "true" or "display:none" in attrs.get("style", "").replace(" ", "").lower():
        return True
    if tag in KEPT_ALWAYS:
        return False
    if attrs.get("role", "").lower() in SKIPPED_ROLES:
        return True
    for token in f"{attrs.get('class', '')} {attrs.get('id', '')}".lower().split():
        words = WORDS.findall(token)
        if words and words[0] not in ("has", "with", "no", "without") and not SKIPPED_WORDS.isdisjoint(words):
            return True
    return False


def _step(tag: str, attrs: dict[str, str]) -> str:
    classes = sorted({DIGITS.sub("", c) for c in attrs.get("class", "").lower().split()}) if attrs else []
    name = DIGITS.sub("", attrs.get("id", "").lower()) if attrs else ""
    return ".".join([tag, *classes]) + (f"#{name}" if name else "")


def blocks(html: str | None, paths: Paths) -> Iterator[tuple[str, int, int]]:
    """Blocks of text in page order: (text, path of the innermost container, characters inside links). Boilerplate is left out."""
    if not html:
        return
    stack: list[_Element] = [_Element("", 0, False)]
    open_tags: dict[str, int] = {}
    buffer: list[str] = []
    in_link = linked = 0
    at, end = 0, len(html)
    last = html.rfind(">")  # no tag ends behind it
    skipping = 0

    def flush():
        nonlocal linked
        text = " ".join(unescape("".join(buffer)).split()) if buffer else ""
        got = (text, stack[-1].path, min(linked, len(text))) if text else None
        buffer.clear()
        linked = 0
        return got

    def pop():
        nonlocal skipping, in_link
        gone = stack.pop()
        open_tags[gone.name] -= 1
        if gone.skip:
            skipping -= 1
        if gone.name == "a":
            in_link -= 1

    def close(family: set[str], borders: set[str]) -> None:
        """End the innermost open tag of a family, with all inside it, unless a border lies between."""
        if not any(open_tags.get(t) for t in family):
            return
        for k in range(len(stack) - 1, 0, -1):
            if stack[k].name in borders:
                return
            if stack[k].name in family:
                while len(stack) > k:
                    pop()
                return

    while at < end:
        m = TOKEN.search(html, at) if at <= last or html.startswith("<!--", at) or "<!--" in html[max(at, last) :] else None
        stop = m.start() if m else end
        if stop > at and not skipping:
            piece = html[at:stop]
            buffer.append(piece)
            if in_link > 0:
                linked += len(piece)
        if not m:
            break
        at = m.end()
        tag = m[2] or m[5]
        if not tag:
            continue
        tag, closing = tag.lower(), (m[1] or m[4]) == "/"
        is_block = tag in BLOCK
        if is_block and (got := flush()):
            yield got
        if tag == "br":
            buffer.append(" ")
            continue
        if closing:
            if open_tags.get(tag):
                while stack[-1].name != tag:
                    pop()
                pop()
            continue
        if tag in VOID:
            continue
        attrs = _attributes(m[3] if m[2] else m[6])
        if tag in RAW:
            ending = re.compile(rf"</{re.escape(tag)}\s*>", re.I).search(html, at)
            at = ending.end() if ending else end
            continue
        if tag in ENDS_P:
            close({"p"}, CONTAINER)
        if tag in SIBLINGS:
            close(*SIBLINGS[tag])
        if (m[3] or m[6] or "").endswith("/") and not is_block:
            continue
        path = paths.below(stack[-1].path, _step(tag, attrs)) if tag in CONTAINER else stack[-1].path
        skip = _is_boilerplate(tag, attrs)
        stack.append(_Element(tag, path, skip))
        open_tags[tag] = open_tags.get(tag, 0) + 1
        skipping += skip
        in_link += tag == "a"
    if got := flush():
        yield got


def own_vote(found: list[tuple[str, int, int]], paths: Paths) -> tuple[int, float] | None:
    """The page's best container path and its score."""
    scores: dict[int, float] = {}
    for text, path, linked in found:
        worth = float(len(text) - linked)
        scores[path] = scores.get(path, 0) + worth
        if paths.parent[path] > 0:
            scores[paths.parent[path]] = scores.get(paths.parent[path], 0) + worth / 2
    top = max(scores.values(), default=0)
    if top <= 0:
        return None
    longest = max(paths.length[p] for p, x in scores.items() if x == top)
    tied = [p for p, x in scores.items() if x == top and paths.length[p] == longest]
    return (tied[0] if len(tied) == 1 else max(tied, key=paths.text)), top


def extract(html: str | None, wanted: list[str] | None) -> str:
    """Text of the blocks at or below the first of the `wanted` paths that holds text here, else below the page's own best path."""
    paths = Paths()
    found = list(blocks(html, paths))
    for text in wanted if wanted is not None and found else []:
        inside = paths.at_or_below(text)
        got = [t for t, p, _ in found if inside[p]]
        if got:
            return "\n\n".join(got)
    best = own_vote(found, paths)
    if best is None:
        return "\n\n".join(t for t, *_ in found)
    inside = paths.at_or_below(paths.text(best[0]))
    return "\n\n".join(t for t, p, _ in found if inside[p])


def host_of(url: Column) -> Column:
    return F.coalesce(F.lower(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/@?#]*@)?([^/:?#]+)", 1)), F.lit(""))


def votes(pages: DataFrame) -> DataFrame:
    """(host, path, pages, score): the votes of all pages, added up."""

    def cast(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            tally: dict[tuple[str, str], list] = {}
            for host, html in zip(batch["host"], batch["html"], strict=True):
                paths = Paths()
                vote = own_vote(list(blocks(html, paths)), paths)
                if vote:
                    entry = tally.setdefault((host, paths.text(vote[0])), [0, 0])
                    entry[0] += 1
                    entry[1] += int(vote[1])
            yield pd.DataFrame([(h, p, n, s) for (h, p), (n, s) in tally.items()], columns=["host", "path", "pages", "score"])

    rows = pages.where("html is not null").select(host_of(F.col("url")).alias("host"), "html")
    cast_votes = rows.mapInPandas(cast, "host string, path string, pages long, score long")
    return cast_votes.groupBy("host", "path").agg(F.sum("pages").alias("pages"), F.sum("score").alias("score"))


def consensus(pages: DataFrame, n_paths: int = 3, least_share: float = 0.05) -> DataFrame:
    """(host, paths): each host's best-voted paths in order, those with at least `least_share` of its votes."""
    counted = votes(pages)
    order = W.partitionBy("host").orderBy(F.desc("pages"), F.desc("score"), "path")
    ranked = counted.withColumn("no", F.row_number().over(order)).where(F.col("no") <= n_paths).withColumn("top", F.max("pages").over(W.partitionBy("host")))
    ranked = ranked.where(F.col("pages") >= F.col("top") * least_share)
    return ranked.groupBy("host").agg(F.array_sort(F.collect_list(F.struct("no", "path"))).alias("p")).select("host", F.col("p.path").alias("paths"))


def main_text(pages: DataFrame, n_paths: int = 3, broadcast_hosts: int = 100_000) -> DataFrame:
    """(page_id, url, text, n_chars), a row for each row of pages.

    The consensus table is broadcast while it has at most `broadcast_hosts` hosts, and joined by shuffle beyond.
    """

    def pull(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            texts = [extract(h, p) for h, p in zip(batch["html"], batch["paths"], strict=True)]
            yield pd.DataFrame({"page_id": batch["page_id"].astype("Int64"), "url": batch["url"], "text": texts, "n_chars": [len(t) for t in texts]})

    best = written(consensus(pages, n_paths), "paths")
    best = F.broadcast(best) if best.count() <= broadcast_hosts else best
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", "html", host_of(F.col("url")).alias("host"))
    return rows.join(best, "host", "left").select("page_id", "url", "html", "paths").mapInPandas(pull, FROM)
