"""Contexts of images on web pages: tag text, text near the image, text near the query word."""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass, field
from html.parser import HTMLParser

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.text import tokens, url_parts

# Elements without content, elements whose text is not shown, list items, and what a new element closes.
VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "source", "track", "wbr"}
HIDDEN = {"script", "style", "noscript", "template", "head"}
LIST_ITEMS = {"li", "dt", "dd", "tr", "option"}
BLOCKS = {"p", "div", "article", "section", "footer", "nav", "ul", "ol", "table", "h1", "h2", "h3", "h4", "blockquote", "form", "header", "main", "dl"}
CLOSES = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
KEEPS = {"ul", "ol", "table", "dl", "select", "body"}
MAX_DEPTH = 200
WORD = re.compile(r"[^\W\d_]+")
SCHEMA = (
    "query_id long, page_id long, image_no int, src string, alt string, "
    "fragments array<struct<origin:string,text:string,depth:int,in_list:boolean>>, stop string, plain_text string"
)
#: Titles that may be held in every worker; with more, those of each page are looked up by a join before it is parsed.
MAX_TITLES = 2_000_000


@dataclass(eq=False)
class Node:
    tag: str
    parent: Node | None = None
    children: list = field(default_factory=list)
    attrs: dict = field(default_factory=dict)

    def words(self, skip: Node | None = None) -> list[str]:
        """Words shown in the subtree, without those of ``skip``."""
        out: list[str] = []
        stack: list = [self]
        while stack:
            x = stack.pop()
            if isinstance(x, str):
                out += x.split()
            elif x is not skip and x.tag not in HIDDEN:
                stack += x.children[::-1]
        return out

    def before(self, stop) -> int:
        """Number of words in front of a node or text of the subtree."""
        n, stack = 0, [self]
        while stack:
            x = stack.pop()
            if x is stop:
                return n
            if isinstance(x, str):
                n += len(x.split())
            elif x.tag not in HIDDEN:
                stack += x.children[::-1]
        return n


class Text(str):
    """A text node; compared by identity when it is looked for."""


class _Builder(HTMLParser):
    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.root = self.here = Node("#root")
        self.depth, self.media = 0, []

    def _close(self, tags: set[str], keep: set[str]) -> None:
        node = self.here
        while node.parent is not None and node.tag not in keep:
            if node.tag in tags:
                self.here = node.parent
                return
            node = node.parent

    def handle_starttag(self, tag, attrs):
        if tag in BLOCKS:
            self._close({"p"}, KEEPS | {"td", "th", "li"})
        if tag in CLOSES:
            self._close(CLOSES[tag], KEEPS)
        node = Node(tag, self.here, attrs={k: v or "" for k, v in attrs})
        self.here.children.append(node)
        if tag in ("img", "a"):
            self.media.append(node)
        if tag not in VOID and self._level() < MAX_DEPTH:
            self.here = node

    def _level(self) -> int:
        n, node = 0, self.here
        while node.parent is not None:
            n, node = n + 1, node.parent
        return n

    def handle_startendtag(self, tag, attrs):
        self.handle_starttag(tag, attrs)
        if tag not in VOID and self.here.tag == tag:
            self.here = self.here.parent

    def handle_endtag(self, tag):
        node = self.here
        while node.parent is not None and node.tag != tag:
            node = node.parent
        if node.parent is not None:
            self.here = node.parent

    def handle_data(self, data):
        if data.strip():
            self.here.children.append(Text(data))


def parse(html: str | None) -> tuple[Node, list[Node]]:
    """The page's tree and its images and links, in document order; never fails on odd markup."""
    builder = _Builder()
    builder.feed(html or "")
    builder.close()
    return builder.root, builder.media


def find_media(root: Node, media: list[Node], kind: str) -> list[tuple[int, str, str, Node]]:
    """(number, source, label, node): images, or links that stand in a list of the navigation."""
    found = [m for m in media if m.tag == "img" and kind in ("img", "both")]
    if kind in ("anchor", "both"):
        found += [m for m in media if m.tag == "a" and _within(m, {"li"})]
    out = []
    for i, m in enumerate(found):
        out.append((i, m.attrs.get("src" if m.tag == "img" else "href", ""), m.attrs.get("alt", "") if m.tag == "img" else " ".join(m.words()), m))
    return out


def _within(node: Node, tags: set[str]) -> bool:
    while node is not None:
        if node.tag in tags:
            return True
        node = node.parent
    return False


def accepted(words: list[str], titles: frozenset[str] | None) -> bool:
    """Whether a text is readable, and holds a title where titles are asked for."""
    found = WORD.findall(" ".join(words).lower())
    return any(len(w) >= 2 for w in found) and (titles is None or any(w in titles for w in found))


def clip(words: list[str], size: int, anchor: int) -> list[str]:
    start = max(0, min(anchor - size // 2, len(words) - size))
    return words[start : start + size]


def climb(start: Node | None, anchor, window: int, titles: frozenset[str] | None, list_rule: bool = True, text_scope: str = "subtree", skip: Node | None = None) -> tuple[str, int, bool, str]:
    """Text, depth, whether in a list, and why the climb ended (text, list, root), going up until a node's text is accepted."""
    node, depth = start, 1
    while node is not None:
        words = node.words(skip) if text_scope == "subtree" else [w for c in node.children if isinstance(c, str) for w in c.split()]
        item = list_rule and node.tag in LIST_ITEMS
        if accepted(words, titles):
            return " ".join(clip(words, window, node.before(anchor) if text_scope == "subtree" else 0)), depth, item or _within(node, LIST_ITEMS), "text"
        if item:
            return "", depth, True, "list"
        node, depth = node.parent, depth + 1
    return "", depth - 1, False, "root"


def query_hits(root: Node, query: str, most: int | None = None) -> list[tuple[Node, Text]]:
    """Text nodes that hold the word, with their parents, in document order: all, or the first ``most``."""
    out, stack = [], [root]
    while stack and (most is None or len(out) < most):
        x = stack.pop()
        for c in x.children:
            if isinstance(c, str) and x.tag not in HIDDEN and query in WORD.findall(c.lower()):
                out.append((x, c))
        stack += [c for c in x.children[::-1] if isinstance(c, Node) and c.tag not in HIDDEN]
    return out[:most]


def page_contexts(html: str, queries: list[tuple[int, str]], mode: str, titles: frozenset[str] | None, window: int = 100, max_hits: int | None = None, list_rule: bool = True, media: str = "img", text_scope: str = "subtree") -> list[tuple]:
    """(query_id, image_no, src, alt, fragments, stop) for every query and image of one page, parsed once."""
    root, found = parse(html)
    images = find_media(root, found, media)
    near = {}
    for no, _, _, node in images:
        text, depth, in_list, stop = climb(node.parent, node, window, titles, list_rule, text_scope, skip=node)
        near[no] = ([("image", text, depth, in_list)] if text else []), stop
    whole = [("page", " ".join(root.words()), 0, False)]
    out = []
    for query_id, query in queries:
        hits = []
        if mode == "sibling":
            for parent, text in query_hits(root, query.lower(), max_hits):
                words, depth, in_list, _ = climb(parent, text, window, titles, list_rule, text_scope)
                if words:
                    hits.append(("query", words, depth, in_list))
        for no, src, alt, _ in images:
            fragments, stop = (whole, "page") if mode == "whole" else (near[no][0] + hits, near[no][1])
            seen: dict[str, tuple] = {}
            for f in fragments:
                seen.setdefault(f[1], f)
            out.append((query_id, no, src, alt, [*seen.values()], stop))
    return out


def titles_of(kb: DataFrame) -> frozenset[str] | DataFrame:
    """The titles as a set for the workers, or as a table (surface) if there are too many for that."""
    titles = kb.select("surface").distinct()
    rows = titles.limit(MAX_TITLES + 1).collect()
    return frozenset(r[0] for r in rows) if len(rows) <= MAX_TITLES else titles


def page_words(html: str | None) -> set[str]:
    """The words that the title rule may meet on a page, hidden ones too."""
    out: set[str] = set()
    stack: list = [parse(html)[0]]
    while stack:
        x = stack.pop()
        if isinstance(x, str):
            out.update(WORD.findall(x.lower()))
        else:
            stack += x.children
    return out


def titles_on_pages(pages: DataFrame, titles: DataFrame) -> DataFrame:
    """page_id and its titles, for the pages that hold one."""

    def split(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            out = [(page_id, w) for page_id, html in zip(pdf["page_id"], pdf["html"], strict=True) for w in page_words(html)]
            yield pd.DataFrame(out, columns=["page_id", "surface"])

    words = pages.select("page_id", "html").mapInPandas(split, "page_id long, surface string")
    return words.join(titles.select("surface").distinct(), "surface").groupBy("page_id").agg(F.collect_set("surface").alias("titles"))


def contexts(results: DataFrame, pages: DataFrame, mode: str = "sibling", titles: frozenset[str] | DataFrame | None = None, media: str = "img", **options) -> DataFrame:
    """query_id, page_id, image_no, src, alt, fragments, stop, plain_text for every result.

    ``pages`` has page_id and html, ``results`` query_id, query and page_id. The
    queries of a page meet at the page, so each page goes to Python once and is
    parsed once. A page without text, or a null one, has empty contexts. Titles
    in a table are joined with the words of the asked pages first, which parses
    them once more; without titles (None) a text needs none.
    """
    asked = results.groupBy("page_id").agg(F.collect_list(F.struct("query_id", "query")).alias("queries"))
    rows = pages.select("page_id", "html").join(asked, "page_id")
    by_page = isinstance(titles, DataFrame)
    fixed = None if by_page else titles
    found = titles_on_pages(rows, titles) if by_page else None
    rows = rows.join(found, "page_id", "left") if by_page else rows.withColumn("titles", F.lit(None).cast("array<string>"))
    spark = results.sparkSession
    rows = rows.repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), "page_id")  # as many as a shuffle of this data is set to have

    def extract(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            out = []
            for page_id, html, queries, held in zip(pdf["page_id"], pdf["html"], pdf["queries"], pdf["titles"], strict=True):
                known = frozenset(() if held is None else held) if by_page else fixed
                for query_id, no, src, alt, fragments, stop in page_contexts(html, [(q["query_id"], q["query"]) for q in queries], mode, known, media=media, **options):
                    rows = [{"origin": o, "text": t, "depth": d, "in_list": i} for o, t, d, i in fragments]
                    out.append((query_id, page_id, no, src, alt, rows, stop, " ".join(f["text"] for f in rows)))
            yield pd.DataFrame(out, columns=["query_id", "page_id", "image_no", "src", "alt", "fragments", "stop", "plain_text"])

    return rows.mapInPandas(extract, SCHEMA)


def plain_context(fragments: Column) -> Column:
    """Fragments' texts without repeats, joined in their order."""
    return F.array_join(F.array_distinct(F.transform(fragments, lambda f: f["text"])), " ")


def tag_context(images: DataFrame) -> DataFrame:
    """``images`` with url_tokens and alt_tokens."""
    return images.withColumns({"url_tokens": url_parts(F.col("src")), "alt_tokens": tokens(F.col("alt"))})


def has_concept(items: DataFrame, kb: DataFrame, keys: tuple[str, ...] = ("item_id",), keep: bool = True) -> DataFrame:
    """Items whose text holds a title (or, with ``keep=False``, none): the table form of the title rule."""
    words = items.select(*keys, F.explode(tokens(F.col("text"))).alias("surface"))
    holding = words.join(kb.select("surface").distinct(), "surface", "left_semi").select(*keys).distinct()
    return items.join(holding, [*keys], "left_semi" if keep else "left_anti")
