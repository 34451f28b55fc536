"""Main text of web pages by a site style tree.

The DOMs of all pages of a host are merged: elements with the same chain of tags, classes and ids are one node of the
host's tree, under the node of their parent. For every node the tree counts over its occurrences which presentations it
takes (the sequence of its children, with the rough length of text between them) and which contents. A node without
children is as important as its content and presentation vary (normalised entropy); a node with children as its
presentation varies and, the fewer presentations it has, as its children are. A branch that is much less important than
the best one beside it is furniture of the host and is removed from each page. Inside an article only branches that
carry a class or id can be, so paragraphs that many pages share stay; an article or main element bounds the rest.

A node that too few pages show cannot be judged. Only for such nodes, tags, roles and class names that declare furniture
decide instead. Scripts, styles, forms and their like are no text and always go.

Counts are summed before they are shuffled, so a hot host costs one row for each distinct content and task. The verdicts
of a host are one row; pages meet it in a join that is broadcast as long as that table is small.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator
from html import unescape

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from twotier.llm.common import Scratch, documents, durable, lean

#: Occurrences that a node needs to be judged; weight of content at a node without children; what each further
#: presentation of a node leaves to its children; share of its best sibling's importance below which a branch goes.
LEAST_PAGES, CONTENT, GAMMA, BOUND = 8, 0.1, 0.9, 0.7
#: Levels of the tree; deeper elements belong to their ancestor's node.
DEPTH = 48

_SPECIAL = re.compile(r"[>\"']")
_NAME = re.compile(r"/?[a-zA-Z][^\s/>]*")
_NAMED = re.compile(r"\b(class|id|role|aria-hidden|hidden|itemprop|style)\b(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?", re.I)
_SPLIT = re.compile(r"[^a-z0-9]+")
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
_RAW = frozenset("script style textarea title noscript template iframe noframes xmp".split())
_BLOCK = frozenset("address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol option p pre section summary table tbody tfoot thead tr ul caption".split())
#: Never text; and furniture where the tree cannot tell.
_DEAD = frozenset("form script style noscript template iframe button select textarea input svg canvas object audio video head title".split())
_NOISE = frozenset("nav footer aside menu dialog".split())
_MAIN = frozenset(("article", "main"))
_HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
_CLOSES_P = _BLOCK - {"body", "html"}
_WORDS = frozenset(
    "nav navbar navigation menu menus breadcrumb breadcrumbs footer sidebar aside ad ads adv advert adverts advertisement advertising adsense sponsor sponsored promo promotion banner cookie cookies consent gdpr notice notices notification alert newsletter subscribe subscription signup popup modal overlay social share sharing sharebar related recommended recommendations comment comments commentlist respond replies disqus discussion widget login search searchbox pagination pager paging skip toolbar masthead colophon copyright disclaimer topbar".split()
)
_ROLES = frozenset("navigation banner contentinfo complementary search form menu menubar dialog alert".split())


def _names(attributes: str) -> tuple[str, bool, bool]:
    """Class and id as one label, whether they declare furniture, whether the main part."""
    label, noise, main = "", False, False
    for m in _NAMED.finditer(attributes):
        key, value = m[1].lower(), (m[2] or m[3] or m[4] or "").lower()
        if key in ("class", "id"):
            label += ("." if key == "class" else "#") + value
            words = set(_SPLIT.split(value))
            noise = noise or bool(words & _WORDS)
        elif key == "role":
            noise, main = noise or value in _ROLES, main or value in ("main", "article")
        elif key == "itemprop":
            main = main or value == "articlebody"
        elif key == "hidden" or key == "aria-hidden" and value == "true" or key == "style" and "display:none" in value.replace(" ", ""):
            noise = True
    return label, noise, main


def tags(html: str) -> Iterator[tuple[int, int, str, str]]:
    """Start and end of every tag (or comment) with its name, ``/`` in front of a closing one, and attributes; each character is looked at a bounded number of times."""
    at, last = 0, html.rfind(">")
    ends = {q: html.rfind(q) for q in "\"'"}
    while (start := html.find("<", at)) >= 0:
        if html.startswith("<!--", start):
            end = html.find("-->", start + 4)
            at = len(html) if end < 0 else end + 3
            yield start, at, "", ""
            continue
        if html.startswith("<![CDATA[", start):
            end = html.find("]]>", start)
            at = len(html) if end < 0 else end + 3
            yield start, at, "", ""
            continue
        if start > last:
            return
        if html.startswith(("<!", "<?"), start):
            at = html.find(">", start) + 1
            yield start, at, "", ""
            continue
        name = _NAME.match(html, start + 1)
        if not name:
            at = start + 1
            continue
        look = name.end()
        while m := _SPECIAL.search(html, look):
            if m[0] == ">":
                break
            # A quote that does not begin a value, or that nothing closes, is a character.
            quoted = html[look : m.start()].rstrip().endswith("=") and m.end() <= ends[m[0]]
            look = html.find(m[0], m.end()) + 1 if quoted else m.end()
        if not m:
            if (end := html.find(">", name.end())) < 0:
                return
        else:
            end = m.start()
        at = end + 1
        tag = name[0].lower()
        yield start, at, tag, html[name.end() : end]
        if tag in _RAW and not html.endswith("/", start, end):
            low = re.compile(f"</{tag}", re.I).search(html, at)
            at = low.start() if low else len(html)


class Element:
    __slots__ = ("tag", "path", "parent", "depth", "own", "removed", "inside", "header", "style", "content", "judged")

    def __init__(self, tag: str, path: int, parent: int, depth: int, own: bool, removed: bool, inside: bool, header: bool):
        self.tag, self.path, self.parent, self.depth, self.own, self.removed, self.inside, self.header = tag, path, parent, depth, own, removed, inside, header
        self.style = self.content = 0


class Page:
    """One parse of a page: its text blocks and, for each element with a name or a sectioning tag, its node, content and presentation.

    ``verdicts`` tells of the nodes that the host's tree has judged whether they are furniture.
    """

    def __init__(self, html: str, verdicts: dict[int, bool] | None = None, learn: bool = False):
        self.blocks: list[tuple[str, bool]] = []  # text, inside a main element
        self.nodes: list[tuple[int, int, int, int, int, bool]] = []  # node, parent, depth, content, presentation, whether it may go
        self.verdicts, self.learn = verdicts or {}, learn
        self.text: list[str] = []
        self.open: dict[str, int] = {}  # tags of the stack
        self.headings = 0
        self.stack = [Element("", 0, 0, 0, False, False, False, False)]
        self._parse(html)

    def _flush(self) -> None:
        if self.text:
            block = " ".join(unescape("".join(self.text)).split())
            self.text.clear()
            if block:
                self.blocks.append((block, self.stack[-1].inside))

    def _add(self, piece: str) -> None:
        if piece:
            top = self.stack[-1]
            if self.learn and not piece.isspace():
                top.content = zlib.crc32(piece.encode("utf-8", "replace"), top.content)
                top.style = hash_text(f"{top.style}#{len(piece).bit_length()}")
            if not top.removed and (not top.header or self.headings):
                self.text.append(piece)

    def _close(self) -> None:
        e = self.stack.pop()
        self.open[e.tag] -= 1
        self.headings -= e.tag in _HEADINGS
        up = self.stack[-1]
        if self.learn:
            up.content = zlib.crc32(e.content.to_bytes(8, "big"), up.content) if e.content else up.content
            if e.own:
                self.nodes.append((e.path, e.parent, e.depth, e.content, e.style, e.tag not in ("html", "body", "main", "article")))

    def _open(self, tag: str, attributes: str) -> None:
        stack = self.stack
        if tag in _CLOSES_P:
            self._end_implied("p")
        if tag == "li":
            self._end_implied("li", ("ul", "ol", "menu"))
        elif tag in ("dt", "dd"):
            self._end_implied("dt", ("dl",))
            self._end_implied("dd", ("dl",))
        elif tag in ("tr", "td", "th"):
            for t in ("td", "th") if tag != "tr" else ("td", "th", "tr"):
                self._end_implied(t, ("table",))
        if tag in _BLOCK:
            self._flush()
        elif tag in ("br", "td", "th", "img"):
            self._add(" ")
        if tag in _VOID:
            return
        top = stack[-1]
        label, noise, main = _names(attributes) if "=" in attributes or "hidden" in attributes else ("", False, False)
        named = bool(label) or tag in ("div", "section", "ul", "ol", "table", "header", "footer", "nav", "aside", "p")
        own = (named or tag in _MAIN) and tag not in _DEAD and top.depth < DEPTH
        path = hash_text(f"{top.path}>{tag}{label}") if own else top.path
        if self.learn:
            top.style = hash_text(f"{top.style}>{tag}{label}")
        inside = top.inside
        header = top.header or tag == "header" and inside
        verdict = self.verdicts.get(path) if own else None
        if tag in _DEAD:
            gone = True
        elif verdict is not None:
            gone = verdict and tag not in _MAIN and (bool(label) or not inside)
        else:
            gone = noise and tag not in ("html", "body", *_MAIN) or tag in _NOISE or tag in _MAIN and "comment" in label or tag == "header" and not inside
        removed = top.removed or gone
        stack.append(Element(tag, path, top.path, top.depth + own, own, removed, inside or (main or tag in _MAIN) and not removed, header))
        self.open[tag] = self.open.get(tag, 0) + 1
        self.headings += tag in _HEADINGS

    def _end_implied(self, tag: str, within: tuple[str, ...] = ()) -> None:
        """Close an open ``tag`` that ends here although nothing says so."""
        if not self.open.get(tag):
            return
        for k in range(len(self.stack) - 1, 0, -1):
            t = self.stack[k].tag
            if t == tag:
                self._flush()
                while len(self.stack) > k:
                    self._close()
                return
            if t in within or t in _BLOCK and t != tag:
                return

    def _end(self, tag: str) -> None:
        if not self.open.get(tag):
            return
        for k in range(len(self.stack) - 1, 0, -1):
            if self.stack[k].tag == tag:
                if tag in _BLOCK or any(e.tag in _BLOCK for e in self.stack[k:]):
                    self._flush()
                while len(self.stack) > k:
                    self._close()
                return
            if tag not in _BLOCK and self.stack[k].tag in _BLOCK:  # </b> of an element that a block has ended
                return

    def _parse(self, html: str) -> None:
        at = 0
        for start, end, tag, attributes in tags(html):
            self._add(html[at:start])
            at = end
            if tag.startswith("/"):
                self._end(tag[1:])
            elif tag:
                self._open(tag, attributes)
        self._add(html[at:])
        self._flush()
        while len(self.stack) > 1:
            self._close()

    def main_text(self) -> str:
        inside = [b for b, main in self.blocks if main]
        return "\n".join(inside or [b for b, _ in self.blocks])


def hash_text(text: str) -> int:
    raw = text.encode("utf-8", "replace")
    return zlib.crc32(raw) << 31 | zlib.adler32(raw) & 0x7FFFFFFF


def host_of(url: F.Column) -> F.Column:
    return F.coalesce(F.lower(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]*)", 1)), F.lit(""))


def node_counts(pages: DataFrame) -> DataFrame:
    """``host, path, parent, depth, content, style, may_go, n``: what the nodes of each host's tree show."""

    def nodes(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in lean(batches):
            out: dict[tuple, int] = {}
            for host, html in zip(batch["host"], batch["html"], strict=True):
                for node in Page(html or "", learn=True).nodes:
                    out[host, *node] = out.get((host, *node), 0) + 1
            yield pd.DataFrame([(*k, n) for k, n in out.items()], columns=["host", "path", "parent", "depth", "content", "style", "may_go", "n"])

    seen = pages.select(host_of(F.col("url")).alias("host"), "html").mapInPandas(nodes, "host string, path long, parent long, depth int, content long, style long, may_go boolean, n long")
    return seen.groupBy("host", "path", "parent", "depth", "content", "style", "may_go").agg(F.sum("n").alias("n"))


def importance(seen: DataFrame, least_pages: int = LEAST_PAGES) -> DataFrame:
    """``host, path, parent, may_go, importance`` of every node with at least ``least_pages`` occurrences.

    The importance of a node is a sum over its branch: each node below it adds its own part, times what every node from
    there up leaves to its children and the child's share of its siblings' occurrences. So one join of nodes with their
    ancestors composes the whole tree, however deep.
    """
    with Scratch() as tmp:

        def entropy(by: str) -> DataFrame:
            parts = seen.groupBy("host", "path", by).agg(F.sum("n").alias("n"))
            m = F.sum("n")
            summed = parts.groupBy("host", "path").agg(m.alias("m"), F.count(F.lit(1)).alias("kinds"), F.sum(F.col("n") * F.log("n")).alias("s"))
            return summed.where(F.col("m") >= max(2, least_pages)).select("host", "path", "m", F.col("kinds").alias(f"{by}s"), ((F.log("m") - F.col("s") / F.col("m")) / F.log("m")).alias(by))

        about = seen.groupBy("host", "path").agg(F.min("parent").alias("parent"), F.min("depth").alias("depth"), F.min("may_go").alias("may_go"))
        both = tmp.durable(entropy("content").drop("contents").join(entropy("style").drop("m"), ["host", "path"]).join(about, ["host", "path"]), "style-entropy")
        siblings = both.groupBy("host", F.col("parent").alias("path")).agg(F.sum("m").alias("below"))
        left = F.when(F.col("below").isNotNull(), F.pow(F.lit(GAMMA), F.col("styles"))).otherwise(F.lit(0.0))
        own = F.when(F.col("below").isNotNull(), (1 - left) * F.col("style")).otherwise(CONTENT * F.col("content") + (1 - CONTENT) * F.col("style"))
        tree = tmp.durable(both.join(siblings, ["host", "path"], "left").select("host", "path", "parent", "depth", "may_go", "m", "below", left.alias("left"), own.alias("own")), "style-tree")
        step = tree.select("host", F.col("path").alias("parent"), F.col("parent").alias("next"), "left", "below")
        rows = tree.select("host", "path", "parent", "m", F.col("own").alias("part"))
        parts = rows.select("host", "path", "part")
        while True:  # one level up in each round
            up = tmp.durable(rows.join(step, ["host", "parent"]).select("host", F.col("parent").alias("path"), F.col("next").alias("parent"), (F.col("part") * F.col("left") * F.col("m") / F.col("below")).alias("part")).groupBy("host", "path", "parent").agg(F.sum("part").alias("part")).join(tree.select("host", "path", "m"), ["host", "path"]), "style-parts")
            if up.isEmpty():
                break
            parts = parts.unionByName(up.select("host", "path", "part"))
            rows = up
        total = parts.groupBy("host", "path").agg(F.sum("part").alias("importance"))
        return durable(tree.join(total, ["host", "path"]).select("host", "path", "parent", "may_go", "importance"), "style-importance")


def style_tree(pages: DataFrame, least_pages: int = LEAST_PAGES, bound: float = BOUND) -> DataFrame:
    """Verdicts of each host: ``host, furniture array<long>, kept array<long>``: the nodes of branches that go and the other judged ones.

    A branch goes if its importance is less than ``bound`` times that of the most important one of the same parent.
    """
    with Scratch() as tmp:
        found = importance(tmp.durable(node_counts(pages), "style-nodes"), least_pages)
        best = F.max("importance").over(Window.partitionBy("host", "parent"))
        judged = found.withColumn("goes", F.col("may_go") & (F.col("importance") < bound * best))
        paths = F.array_sort(F.collect_list(F.when(F.col("goes"), F.col("path"))))
        return durable(judged.groupBy("host").agg(paths.alias("furniture"), F.array_sort(F.collect_list(F.when(~F.col("goes"), F.col("path")))).alias("kept")), "style-verdicts")


def extract(pages: DataFrame, verdicts: DataFrame | None = None) -> DataFrame:
    """Main text of every row: ``page_id, url, text, n_chars``. A null or empty html gives the empty text; repeated rows give the same text each."""
    tree = style_tree(pages) if verdicts is None else verdicts
    rows = pages.select("page_id", "url", "html", host_of(F.col("url")).alias("host")).join(tree, "host", "left").select("page_id", "url", "html", "furniture", "kept")

    def texts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict[tuple, dict[int, bool]] = {}
        for batch in lean(batches):  # ids stay in Arrow: pandas makes a column with a null a float one
            out = []
            for html, gone, kept in zip(batch.column("html"), batch.column("furniture"), batch.column("kept"), strict=True):
                key = (tuple(gone.as_py() or ()), tuple(kept.as_py() or ()))
                if key not in known:
                    if len(known) > 100:
                        known.clear()
                    known[key] = dict.fromkeys(key[0], True) | dict.fromkeys(key[1], False)
                out.append(Page(html.as_py() or "", known[key]).main_text())
            yield pa.RecordBatch.from_arrays([batch.column("page_id"), batch.column("url"), pa.array(out, pa.string()), pa.array([len(x) for x in out], pa.int64())], names=["page_id", "url", "text", "n_chars"])

    return rows.mapInArrow(texts, f"page_id {dict(pages.dtypes)['page_id']}, url string, text string, n_chars long")


def op2_style_tree_text(spark, sf_dir):
    return extract(documents(spark, sf_dir, "pages"))
