"""Main text of web pages by site style trees.

The elements of a host's pages are merged by path, the chain of tags with their class and id. Over the distinct pages that have a path,
two things are counted. What it shows as *presentation*, the sequence of its children's styles: the entropy of the sequences, divided
by the most it could be, is 0 where all pages are laid out alike and 1 where each is different. What it shows as *content*, the
texts that stand right in it: one less the mean entropy of each text over pages, 1 where no text comes twice and 0 where every page
has the same ones. A node's importance is that of its presentation if it only has children, of its content if it only has text, else the
greater. On a page, a branch's importance mixes that of its root with the mean of its children's; the root weighs more the more
styles it has.

A branch goes if its importance, times a weight for what its markup says of it, is below ``threshold``. The weights: 0 for what is never shown as text (scripts,
styles, controls); one half for navigation and page headers, so that the tree decides where it knows the node; 0.3, which decides by itself, for adverts, footers, asides, forms,
notices and comments, and for navigation that the tree does not know; 0.6 for ambiguous names of a branch that holds more than a few
words outside of links. Where a page marks its article, only that is read; a header within it holds its title and stays.

Statistics are summed by task before the shuffle, first by (host, path, value), then by (host, path); a host with a third of all
pages is spread over its values. Paths on at least ``min_pages`` pages and of less than full importance are kept as the
host's tree; the trees are broadcast if they hold at most ``broadcast_rows`` entries. Beyond that, pages meet their host's tree in groups of
some ``group_pages`` pages: a larger host is dealt over several groups, each of which holds the tree once.

Markup is read in time that is linear in its length, whatever it holds.

Defined results: a null or blank page gives an empty text; a null url is the host of the empty string; repeated rows are
kept and count as one page in the statistics; an unfinished tag at the end of a page is dropped; an empty table gives an empty result; further columns are
ignored. Hosts are compared in lower case, without a port.
"""

from __future__ import annotations

import html
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import Scratch, tidied, tidied_group

TAG = re.compile(r"<(/?)([a-zA-Z][^\s/>]*)")
#: Attributes up to the tag's end, quoted values whole.
WITHIN = re.compile(r"""[^>"']*+(?:(?:"[^"]*+"|'[^']*+')[^>"']*+)*+""")
ATTRIBUTE = re.compile(r"""(?:^|[\s"'])(class|id|role|hidden|aria-label)\b(?:\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+))?""", re.I)
RAW = {t: re.compile(rf"</{t}\b", re.I) for t in ("script", "style", "title", "textarea", "iframe", "noscript", "xmp", "noembed", "noframes")}
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
BLOCKS = frozenset("address article aside blockquote body center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol option p pre section summary table tbody tfoot thead tr ul".split())
#: Opening one of these ends an open one of the same set.
SIBLINGS = {t: frozenset(s.split()) for s in ("li", "dt dd", "tr", "td th", "option", "thead tbody tfoot") for t in s.split()}
FENCES = frozenset("ul ol dl table td th article main section aside nav header footer div body blockquote form".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
#: Never text.
HIDDEN = frozenset("head script style title textarea iframe noscript template button select option input svg canvas object embed audio video label datalist map xmp noembed noframes".split())
#: What markup says of a branch.
NOTHING, AMBIGUOUS, NAVIGATION, APART, NEVER = range(5)
TAGS = {t: NAVIGATION for t in ("nav", "menu", "header")} | {t: APART for t in ("footer", "aside", "form", "dialog", "fieldset")} | {t: NEVER for t in HIDDEN}
ROLES = {r: NAVIGATION for r in "navigation menu menubar toolbar banner".split()} | {r: APART for r in "contentinfo complementary search dialog alertdialog alert form".split()}
#: Words of a class or id.
WORDS = (
    {w: APART for w in "ad ads adv advert adverts advertisement advertisements advertising adsense sponsor sponsored sponsors promo promos promotion promoted sidebar sidebars comment comments commentlist disqus replies cookie cookies consent gdpr popup modal newsletter pagination pager share sharing signup login copyright footer footnav".split()}
    | {w: NAVIGATION for w in "nav navbar navigation menu menus breadcrumb breadcrumbs masthead topbar".split()}
    | {w: AMBIGUOUS for w in "banner header discussion reply respond notice notices notification alert overlay subscribe social related recommended recommendations widget widgets toolbar disclaimer skip teaser".split()}
)
#: Words beside them that tell of a layout, as in "has-sidebar".
LAYOUT_WORDS = frozenset(("has", "with", "no", "without"))
KNOWN_WEIGHT, ALONE_WEIGHT, AMBIGUOUS_WEIGHT = 0.5, 0.3, 0.6
#: Words outside of links up to which an ambiguous name counts in full.
FEW_WORDS = 3
#: What a node keeps of its children's importance, by the number of its styles.
DECAY = 0.9
#: Nodes of this importance are as good as not known.
FULL = 0.95


@dataclass
class Page:
    """Elements in page order (parents first) and the page's text in order; a text of None ends a block. ``says``: what an element's markup says of it."""

    parent: list[int] = field(default_factory=lambda: [-1])
    tag: list[str] = field(default_factory=lambda: ["#"])
    marked: list[str] = field(default_factory=lambda: [""])
    path: list[int] = field(default_factory=lambda: [0])
    says: list[int] = field(default_factory=lambda: [NOTHING])
    inside: list[str] = field(default_factory=lambda: [""])
    flow: list[tuple[int, str | None]] = field(default_factory=list)

    def open(self, parent: int, tag: str, attributes: str) -> int:
        inside = tag if tag == "article" or tag == "main" and not self.inside[parent] else self.inside[parent]
        says, marks = TAGS.get(tag, NOTHING), []
        if tag == "header" and self.inside[parent]:
            says = NOTHING
        for name, value in ATTRIBUTE.findall(attributes):
            value = value.strip("\"'")
            if name.lower() == "role":
                says = max(says, ROLES.get(value.lower(), NOTHING))
            elif name.lower() == "hidden":
                says = NEVER
            elif name.lower() != "aria-label":
                words = re.split(r"[^a-z]+", re.sub(r"(?<=[a-z])(?=[A-Z])", " ", value).lower())
                if tag not in ("article", "main", "html", "body") and LAYOUT_WORDS.isdisjoint(words):
                    says = max([says, *(WORDS.get(w, NOTHING) for w in words)])
                marks.append(re.sub(r"\d+", "0", value))
        self.parent.append(parent)
        self.tag.append(tag)
        self.marked.append(" ".join(marks))
        self.path.append(xxhash.xxh64_intdigest(f"{self.path[parent]} {tag} {self.marked[-1]}") >> 1)
        self.says.append(says)
        self.inside.append(inside)
        return len(self.tag) - 1


def markup(source: str) -> Iterator[tuple[int, int, bool, str, str]]:
    """(start, end, closing, tag, attributes) of each tag; comments and declarations have an empty tag. Sent positions are gone on from."""
    at, quoted = 0, True
    while (start := source.find("<", at)) >= 0:
        if source.startswith("<!--", start):
            end = source.find("-->", start + 4)
            end = end + 3 if end >= 0 else len(source)
            found = False, "", ""
        elif head := TAG.match(source, start):
            end = WITHIN.match(source, head.end()).end() if quoted else len(source)
            if end >= len(source):  # the quotes do not pair: from here on a tag ends at the next bracket
                quoted, end = False, source.find(">", head.end())
            if end < 0:
                end = len(source)
                found = False, "", ""
            else:
                found = bool(head[1]), head[2].lower(), source[head.end() : end]
                end += 1
        elif source[start + 1 : start + 2] in ("!", "?", "/"):
            end = source.find(">", start)
            end = end + 1 if end >= 0 else len(source)
            found = False, "", ""
        else:
            at = start + 1
            continue
        at = (yield start, end, *found) or end


def parse(source: str) -> Page:
    """The page's elements and text; end tags may be missing or in excess."""
    page, stack, at = Page(), [0], 0
    opened: Counter = Counter()

    def close_to(depth: int) -> None:
        for i in stack[depth:]:
            if page.tag[i] in BLOCKS:
                page.flow.append((i, None))
                break
        opened.subtract(page.tag[i] for i in stack[depth:])
        del stack[depth:]

    def close_nearest(tags: frozenset[str], fences: frozenset[str]) -> None:
        if any(opened[t] for t in tags):
            for depth in range(len(stack) - 1, 0, -1):
                if page.tag[stack[depth]] in tags:
                    return close_to(depth)
                if page.tag[stack[depth]] in fences:
                    return None
        return None

    def text(upto: int) -> None:
        if upto > at:
            page.flow.append((stack[-1], source[at:upto]))

    tags = markup(source)
    found = next(tags, None)
    while found:
        start, end, closing, tag, attributes = found
        text(start)
        at = end
        if closing:
            close_nearest(frozenset((tag,)), frozenset())
        elif tag:
            if tag in BLOCKS:  # a block ends an open paragraph
                close_nearest(PARAGRAPH, FENCES)
            if same := SIBLINGS.get(tag):
                close_nearest(same, FENCES - same)
            if tag == "body":
                close_nearest(frozenset(("head",)), frozenset())
            if tag in BLOCKS:
                page.flow.append((stack[-1], None))
            elif tag in ("br", "td", "th"):
                page.flow.append((stack[-1], " "))
            node = page.open(stack[-1], tag, attributes)
            if tag not in VOID and not (attributes.endswith("/") and tag not in BLOCKS and tag not in RAW):
                if tag in RAW:
                    behind = RAW[tag].search(source, at)
                    at = behind.start() if behind else len(source)
                stack.append(node)
                opened[tag] += 1
        try:
            found = tags.send(at)
        except StopIteration:
            break
    text(len(source))
    holds = [t in ("article", "main") for t in page.tag]
    for i in range(len(page.tag) - 1, 0, -1):
        holds[page.parent[i]] |= holds[i]
        if holds[i] and page.tag[i] == "form":  # a form around the article is the page's frame
            page.says[i] = NOTHING
    return page


PARAGRAPH = frozenset(("p",))


def clean(text: str) -> str:
    return " ".join(html.unescape(text).split())


def values(page: Page) -> set[tuple[int, int]]:
    """(path, value) of what the page shows in elements that may be text: of presentation, one even value a path; of content, an odd one a text."""
    n = len(page.tag)
    never = [s == NEVER for s in page.says]
    kids: dict[int, list[str]] = {}
    for i in range(1, n):
        never[i] = never[i] or never[page.parent[i]]
        if not never[i]:
            kids.setdefault(page.path[page.parent[i]], []).append(f"{page.parent[i]}<{page.tag[i]} {page.marked[i]}>")
            kids.setdefault(page.path[i], [])
    out, first = set(), {}
    for i in range(n):
        first.setdefault(page.path[i], i)
    for path, styles in kids.items():
        shape = "\x00".join(x.partition("<")[2] for x in styles)
        out.add((path, xxhash.xxh64_intdigest(shape) >> 1 & ~1))
    for i, text in page.flow:
        if text and not never[i] and not text.isspace():
            out.add((page.path[i], xxhash.xxh64_intdigest(text.strip().encode("utf-8", "surrogatepass")) >> 1 | 1))
    return out


def weights(page: Page, tree: dict[int, tuple[float, int]]) -> list[float]:
    """What a branch's importance is multiplied by, for what its markup says."""
    n = len(page.tag)
    if AMBIGUOUS in page.says:
        spoken, in_link = [0] * n, [t == "a" for t in page.tag]
        for i in range(1, n):
            in_link[i] = in_link[i] or in_link[page.parent[i]]
        for i, text in page.flow:
            if text and not in_link[i]:
                spoken[i] += len(text.split())
        for i in range(n - 1, 0, -1):
            spoken[page.parent[i]] += spoken[i] + (FEW_WORDS + 1) * (page.tag[i] in HEADINGS)
    out = [1.0] * n
    for i, says in enumerate(page.says):
        if says == NEVER:
            out[i] = 0.0
        elif says == APART:
            out[i] = ALONE_WEIGHT
        elif says == NAVIGATION:
            out[i] = KNOWN_WEIGHT if page.path[i] in tree else ALONE_WEIGHT
        elif says == AMBIGUOUS:
            out[i] = AMBIGUOUS_WEIGHT if spoken[i] > FEW_WORDS else ALONE_WEIGHT
    return out


def importance(page: Page, tree: dict[int, tuple[float, int]]) -> list[float]:
    """Importance of each element's branch; 1 where the tree does not know the element. ``tree``: a node's own importance and number of styles."""
    n = len(page.tag)
    out, total, kids = [1.0] * n, [0.0] * n, [0] * n
    for i in range(n - 1, 0, -1):
        if known := tree.get(page.path[i]):
            own, styles = known
            kept = DECAY ** max(1, styles)
            out[i] = (1 - kept) * own + kept * total[i] / kids[i] if kids[i] else own
        p = page.parent[i]
        total[p], kids[p] = total[p] + out[i], kids[p] + 1
    return out


def main_text(page: Page, tree: dict[int, tuple[float, int]], threshold: float) -> str:
    """The page's blocks without the branches whose weighted importance is low."""
    n = len(page.tag)
    out = [False] * n
    for i, (own, weight) in enumerate(zip(importance(page, tree), weights(page, tree), strict=True)):
        frame = page.tag[i] in ("#", "html", "body")
        out[i] = i > 0 and (out[page.parent[i]] or own * weight < threshold and not frame)
    shown = {page.inside[i] for i, t in page.flow if t and not out[i] and not t.isspace()}
    wanted = next((k for k in ("article", "main") if k in shown), None)
    blocks, held = [], []
    for i, text in page.flow:
        if text is None:
            blocks.append("".join(held))
            held.clear()
        elif not out[i] and (wanted is None or page.inside[i] == wanted or wanted == "main" and page.inside[i]):
            held.append(text)
    blocks.append("".join(held))
    return "\n".join(filter(None, map(clean, blocks)))


def host(url: Column) -> Column:
    return F.lower(F.regexp_extract(F.coalesce(url, F.lit("")), r"^(?:[A-Za-z][A-Za-z0-9+.-]*:)?//(?:[^/?#@]*@)?([^/?#:]*)", 1))


def style_trees(pages: DataFrame, *, min_pages: int) -> DataFrame:
    """``host, path, importance, styles`` of the nodes on at least ``min_pages`` distinct pages of their host that are not of full importance."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            seen: set[tuple[str, int, int, int]] = set()
            for h, source in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                text = source.as_py() or ""
                whole = xxhash.xxh64_intdigest(text.encode("utf-8", "surrogatepass")) >> 1
                seen.update((h, path, value, whole) for path, value in values(parse(text)))
            h, path, value, whole = (list(c) for c in zip(*seen, strict=True)) if seen else ([], [], [], [])
            yield pa.RecordBatch.from_arrays([pa.array(h, pa.string()), pa.array(path, pa.int64()), pa.array(value, pa.int64()), pa.array(whole, pa.int64())], ["host", "path", "value", "page"])

    rows = pages.select("host", "html").mapInArrow(tidied(run), "host string, path long, value long, page long").distinct()
    counts = rows.groupBy("host", "path", "value").agg(F.count("*").alias("c"))
    c, style = F.col("c"), F.col("value") % 2 == 0
    spread = counts.groupBy("host", "path").agg(
        F.sum(F.when(style, c)).alias("m"), F.sum(F.when(style, c * F.log("c"))).alias("s"), F.count_if(style).alias("styles"), F.count_if(~style).alias("texts"), F.sum(F.when(~style, F.log("c"))).alias("t")
    )
    scored = spread.where(F.col("m") >= max(2, min_pages))
    layout = (F.log("m") - F.col("s") / F.col("m")) / F.log("m")
    content = F.when(F.col("texts") > 0, 1 - F.least(F.lit(1.0), F.col("t") / F.col("texts") / F.log("m")))
    own = F.when((F.col("styles") == 1) & content.isNotNull(), content).otherwise(F.greatest(layout, content))
    return scored.withColumn("importance", own).where(F.col("importance") < FULL).select("host", "path", "importance", F.col("styles").cast("int").alias("styles"))


Tree = dict[int, tuple[float, int]]


def _extracted(keys: pa.Array, urls: pa.Array, sources: pa.Array, trees: Iterator[Tree], threshold: float) -> list[pa.Array]:
    found = [main_text(parse(source.as_py() or ""), tree, threshold) for source, tree in zip(sources, trees, strict=True)]
    return [keys, urls, pa.array(found, pa.string()), pa.array(np.array([len(t) for t in found], np.int64))]


NAMES = ["key", "url", "text", "n_chars"]


def extract(
    pages: DataFrame, scratch: Scratch, *, key: str = "page_id", url: str = "url", source: str = "html", min_pages: int = 5, threshold: float = 0.35, broadcast_rows: int = 200_000, group_pages: int = 500
) -> DataFrame:
    """``key, url, text, n_chars`` of every page."""
    rows = pages.select(pages[key].alias("key"), pages[url].alias("url"), host(pages[url]).alias("host"), pages[source].alias("html"))
    nodes = scratch.table(style_trees(rows, min_pages=min_pages), "trees")
    schema = f"key {pages.schema[key].dataType.simpleString()}, url string, text string, n_chars long"
    if nodes.count() <= broadcast_rows:
        known: dict[str, Tree] = {}
        for r in nodes.collect():
            known.setdefault(r["host"], {})[r["path"]] = r["importance"], r["styles"]
        held = pages.sparkSession.sparkContext.broadcast(known)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                trees = (held.value.get(h, {}) for h in batch.column(2).to_pylist())
                yield pa.RecordBatch.from_arrays(_extracted(batch.column(0), batch.column(1), batch.column(3), trees, threshold), NAMES)

        return rows.select("key", "url", "host", "html").mapInArrow(tidied(run), schema).withColumnRenamed("key", key)

    def group(own: pa.Table, tree: pa.Table) -> pa.Table:
        one = {p: (i, s) for p, i, s in zip(*(tree.column(c).to_pylist() for c in ("path", "importance", "styles")), strict=True)}
        columns = _extracted(own.column("key"), own.column("url"), own.column("html"), iter([one] * own.num_rows), threshold)
        return pa.table(columns, names=NAMES)

    # hosts of many pages are few; they are dealt over groups, and their tree with them
    large = rows.groupBy("host").agg(F.count("*").alias("n")).where(F.col("n") > group_pages).select("host", F.ceil(F.col("n") / group_pages).alias("groups"))
    large = scratch.table(large, "large")
    salted = rows.join(large, "host", "left").withColumn("salt", F.pmod(F.xxhash64("key", "html"), F.coalesce("groups", F.lit(1))))
    copies = nodes.join(large, "host", "left").withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.coalesce("groups", F.lit(1)) - 1)))
    return salted.drop("groups").groupBy("host", "salt").cogroup(copies.drop("groups").groupBy("host", "salt")).applyInArrow(tidied_group(group), schema).withColumnRenamed("key", key)
