"""Main text of web pages, with removal of a site's recurring subtrees.

A page becomes a light tree. Subtrees of elements, outside the declared main part and
inside it, are hashed by tag, text and children; Spark counts on how many pages of a host each hash
occurs, and those on many are the host's template, deleted before extraction. What
markup itself declares to be no article (menus, forms, adverts and so on) goes too.
"""

from __future__ import annotations

import html as _html
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from walkprox.llm.pretokens import text_slices

TAG = re.compile(r"""<(?:!--.*?(?:-->|\Z)|!\[CDATA\[.*?(?:\]\]>|\Z)|[!?][^>]*(?:>|\Z)|(/?)([a-zA-Z][^\s/>]*)((?:"[^"]*"|'[^']*'|[^'">]+)*+)(?:>|\Z)|(/?)([a-zA-Z][^\s/>]*)([^>]*)(?:>|\Z))""", re.DOTALL)
ATTRIBUTE = re.compile(r"""([^\s"'<>/=]+)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+)))?""")
#: Fixed values of the HTML standard: elements without content, with raw text, and those that end an open paragraph.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript template xmp iframe noembed noframes".split())
BLOCK = frozenset("address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol p pre search section summary table tbody tfoot thead tr ul".split())
GAP = frozenset("br td th option img input wbr hr".split())
#: Elements that never hold article text.
NOT_TEXT = frozenset("script style textarea title noscript template xmp iframe noembed noframes head nav footer aside form button select option datalist input object embed svg canvas audio video map dialog menu search".split())
#: Words of a class or id that mark boilerplate.
MARKS = frozenset(
    "ad ads adv advert adverts advertisement advertising adsense banner promo promotion sponsor sponsored cookie cookies consent gdpr notice notices disclaimer alert popup modal overlay newsletter subscribe subscription signup sidebar sidenav aside widget widgets related recommended share sharing social comment comments commentlist disqus reply replies respond discussion breadcrumb breadcrumbs pagination pager menu submenu nav navbar navigation topbar toolbar footer login search skip".split()
)
#: The same, outside of an article only.
OUTER_MARKS = frozenset("header masthead sitehead hero".split())
ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar toolbar".split())
#: An element of these closes open ones of the given kinds, up to the nearest of the limits.
CLOSES = {"li": ({"li"}, {"ul", "ol", "menu"}), "dt": ({"dt", "dd"}, {"dl"}), "dd": ({"dt", "dd"}, {"dl"}), "tr": ({"tr", "td", "th"}, {"table"}), "td": ({"td", "th"}, {"tr", "table"}), "th": ({"td", "th"}, {"tr", "table"}), "option": ({"option"}, {"select", "datalist"})}
PARAGRAPH_LIMITS = frozenset("article aside blockquote body button details dialog div fieldset figcaption figure footer form header li main nav section table td th ul ol".split())


#: Elements that group others; inside an article only these are boilerplate by their class, and template whatever their length.
GROUPS = frozenset("address article aside center details div dl figure footer form header nav ol section table ul".split())
#: Elements whose ids are names of headings and passages.
NAMED = frozenset("h1 h2 h3 h4 h5 h6 p section article main li dt dd blockquote".split())
#: Other blocks inside an article are template only from so many words on.
SENTENCES, LEAST_WORDS = frozenset("p li dd dt blockquote pre".split()), 8


class Node:
    __slots__ = ("tag", "attributes", "children", "hash", "main")

    def __init__(self, tag: str, attributes: str, main: bool):
        self.tag, self.attributes, self.children, self.hash, self.main = tag, attributes, [], 0, main

    def marks(self) -> tuple[set[str], set[str], bool]:
        """Whole classes and id, the words in them, and whether role or a hidden attribute rules the element out. Ids of headings and passages are names, not marks."""
        whole, out = set(), False
        for m in ATTRIBUTE.finditer(self.attributes):
            name, value = m[1].lower(), (m[2] or m[3] or m[4] or "").lower()
            if name == "class" or (name == "id" and self.tag not in NAMED):
                whole.update(value.split())
            elif name == "role":
                out |= value in ROLES
            elif name == "hidden" or name == "aria-hidden":
                out |= name == "hidden" or value == "true"
        return whole, {w for k in whole for w in re.split(r"[^a-z0-9]+", k)}, out

    def boilerplate(self) -> bool:
        if self.tag in NOT_TEXT or (self.tag == "header" and not self.main):
            return True
        if not self.attributes or self.tag in ("html", "body"):
            return False
        whole, words, out = self.marks()
        if self.main:
            return out or (self.tag in GROUPS and bool(whole & MARKS))
        return out or bool((whole if self.tag in NAMED else words) & MARKS) or bool(words & OUTER_MARKS)

    def may_be_template(self) -> bool:
        """Whether the element is deleted where its host repeats it."""
        if not self.main:
            return True
        if self.tag in ("article", "main"):
            return False
        return self.tag in GROUPS or (self.tag in SENTENCES and len(" ".join(self.texts()).split()) >= LEAST_WORDS)

    def texts(self) -> Iterator[str]:
        stack: list = [self]
        while stack:
            item = stack.pop()
            if isinstance(item, str):
                yield item
            elif item.tag not in NOT_TEXT:
                stack.extend(reversed(item.children))


def parse(html: str) -> Node:
    """The page's tree. Unclosed and stray tags are mended; a tag cut off by the end of the page is dropped."""
    root = Node("#root", "", False)
    stack, at, n = [root], 0, len(html)

    def close(upto: int) -> None:
        while len(stack) > upto:
            node = stack.pop()
            h = xxhash.xxh64(node.tag)
            for c in node.children:
                h.update(c.hash.to_bytes(8, "little") if isinstance(c, Node) else " ".join(c.split()))
            node.hash = h.intdigest()

    while at < n:
        m = TAG.search(html, at)
        if not m:
            stack[-1].children.append(html[at:])
            break
        if m.start() > at:
            stack[-1].children.append(html[at : m.start()])
        at = m.end()
        name = (m[2] or m[5] or "").lower()
        if not name:
            continue
        if m[1] or m[4]:
            for i in range(len(stack) - 1, 0, -1):
                if stack[i].tag == name:
                    close(i)
                    break
            continue
        if name in BLOCK:
            for i in range(len(stack) - 1, 0, -1):
                if stack[i].tag == "p":
                    close(i)
                    break
                if stack[i].tag in PARAGRAPH_LIMITS:
                    break
        if name in CLOSES:
            kinds, limits = CLOSES[name]
            for i in range(len(stack) - 1, 0, -1):
                if stack[i].tag in limits:
                    break
                if stack[i].tag in kinds:
                    close(i)
        if not html.endswith(">", m.start(), m.end()):
            break
        attributes = m[3] or m[6] or ""
        node = Node(name, attributes, stack[-1].main or name in ("article", "main"))
        stack[-1].children.append(node)
        if name in VOID:
            continue
        if name in RAW:
            end = re.compile(rf"</{re.escape(name)}(?=[\s/>]|\Z)[^>]*(?:>|\Z)", re.IGNORECASE).search(html, at)
            node.children.append(html[at : end.start() if end else n])
            node.hash = xxhash.xxh64_intdigest(node.tag + node.children[0])
            at = end.end() if end else n
            continue
        stack.append(node)
    close(0)
    return root


def _walk(root: Node) -> Iterator[Node]:
    stack = [root]
    while stack:
        node = stack.pop()
        yield node
        stack.extend(c for c in reversed(node.children) if isinstance(c, Node))


def outer_subtrees(html: str) -> set[int]:
    """Hashes of the page's element subtrees that may be template: all outside its article, groups and longer passages inside."""
    return {node.hash for node in _walk(parse(html)) if node.may_be_template() and node.tag not in ("#root", "html", "body", "head", "meta", "link", "br", "script", "style", "title") and any(not isinstance(c, Node) or c.children for c in node.children)}


def main_text(html: str, template: set[int] | frozenset[int] = frozenset()) -> str:
    """Blocks of the page's main part, in order, joined by an empty line."""
    root = parse(html)

    def roots(kind: str) -> list[Node]:
        found, stack = [], [root]
        while stack:
            node = stack.pop()
            if node.tag == kind and not node.boilerplate():
                found.append(node)
            elif not node.boilerplate() or node.tag in ("#root", "html", "body"):
                stack.extend(c for c in reversed(node.children) if isinstance(c, Node))
        return found

    def repeated(top: Node) -> set[int]:
        """The article's subtrees that are the host's template; none if they are over half of its text, since then the article itself recurs."""
        found, size, stack = set(), 0, list(top.children) if template and top.main else []
        while stack:
            node = stack.pop()
            if isinstance(node, str) or node.boilerplate():
                continue
            if node.hash in template and node.may_be_template():
                found.add(id(node))
                size += sum(len("".join(t.split())) for t in node.texts())
            else:
                stack.extend(node.children)
        return found if found and 2 * size <= sum(len("".join(t.split())) for t in top.texts()) else set()

    blocks, buffer = [], []

    def flush() -> None:
        if text := " ".join(_html.unescape("".join(buffer)).split()):
            blocks.append(text)
        buffer.clear()

    for top in roots("article") or roots("main") or [root]:
        stack: list = [top]
        gone = repeated(top)
        flush()
        while stack:
            item = stack.pop()
            if item is None:
                flush()
            elif isinstance(item, str):
                buffer.append(item)
            else:
                if item is not top and (item.boilerplate() or (not item.main and item.hash in template) or id(item) in gone):
                    if item.tag in BLOCK:
                        flush()
                    continue
                if item.tag in BLOCK:
                    flush()
                    stack.append(None)
                elif item.tag in GAP:
                    buffer.append(" ")
                stack.extend(reversed(item.children))
        flush()
    return "\n\n".join(blocks)


def host_of(url: str) -> Column:
    return F.lower(F.coalesce(F.regexp_extract(F.col(url), r"^(?:[A-Za-z][A-Za-z0-9+.-]*:)?//(?:[^/?#@]*@)?([^/?#:]*)", 1), F.lit("")))


#: Template tables of at most so many hashes are broadcast.
MOST_BROADCAST_HASHES = 1_000_000


def site_templates(pages: DataFrame, *, url_col: str = "url", html_col: str = "html", least_pages: int = 8) -> DataFrame:
    """``host, hashes``: subtrees on at least ``least_pages`` of a host's pages, however many it has."""

    def hashes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [outer_subtrees(t) for _, texts in text_slices(batch.column(1)) for t in texts]
            stops = np.cumsum([0, *map(len, found)]).astype(np.int32)
            flat = np.fromiter((h for s in found for h in s), np.uint64, int(stops[-1]))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(pa.array(stops), pa.array(flat.view(np.int64)))], names=["host", "hashes"])

    seen = pages.select(host_of(url_col).alias("host"), F.col(html_col).alias("html")).mapInArrow(hashes, "host string, hashes array<long>")
    counts = seen.select("host", F.explode("hashes").alias("hash")).groupBy("host", "hash").agg(F.count("*").alias("pages"))
    often = counts.where(F.col("pages") >= least_pages)
    return often.groupBy("host").agg(F.collect_list("hash").alias("hashes"))


def extract_pages(pages: DataFrame, *, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", least_pages: int = 8) -> DataFrame:
    """One row per page: key, url, ``text`` and ``n_chars`` (its code points).

    A null or empty html has the empty text; a null url belongs to the nameless host;
    repeated rows and null keys keep a row each; whole pages are read whatever their
    length; an empty table gives none; other columns are ignored.
    """
    from walkprox.llm.common import stored

    templates = stored(site_templates(pages, url_col=url_col, html_col=html_col, least_pages=least_pages), "html-templates")
    size = templates.agg(F.sum(F.size("hashes"))).first()[0] or 0
    slim = pages.select(F.col(id_col).alias("key"), F.col(url_col).alias("url"), F.col(html_col).alias("html"), host_of(url_col).alias("host"))
    kind = slim.schema["key"].dataType.simpleString()
    marked = slim.join(F.broadcast(templates) if size <= MOST_BROADCAST_HASHES else templates, "host", "left").select("key", "url", "html", "host", "hashes")

    def extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, frozenset[int]] = {}
        for batch in batches:
            hosts, lists, out = batch.column(3).to_pylist(), batch.column(4), []
            for first, texts in text_slices(batch.column(2)):
                for i, text in enumerate(texts, first):
                    if hosts[i] not in held:
                        if len(held) > 10_000:
                            held.clear()
                        own = lists[i].values
                        held[hosts[i]] = frozenset(own.to_numpy().view(np.uint64).tolist()) if lists[i].is_valid and len(own) else frozenset()
                    out.append(main_text(text, held[hosts[i]]))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(out, pa.string()), pa.array([len(t) for t in out], pa.int64())], names=["key", "url", "text", "n_chars"])

    return marked.mapInArrow(extract, f"key {kind}, url string, text string, n_chars long").select(F.col("key").alias(id_col), F.col("url").alias(url_col), "text", "n_chars")
