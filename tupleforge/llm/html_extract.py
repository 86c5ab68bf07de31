"""Main text of web pages by consensus paths of hosts.

Each page scores the paths of its containers (elements that hold paragraphs) by all text below them, less what stands in
links, where a path is the tags and classes from the body down with digits generalised. So a headline, a lead or a further
section makes the common ancestor beat the part that holds most text; of equal paths the deepest is the page's choice. Spark
adds the choices up by host, and how often a path was whole, that is, no other path had more text; every path with text has its say. A
host's path is the most frequent choice, or the nearest path above it that is whole on most pages, so one odd page, or one long comment
thread, doesn't decide; every page is then extracted again from the elements on its host's path, or from its own best path where
it has none there.

Elements whose names say that they hold something else (a menu, a notice, comments) are left out. A name counts by what it names, not
by the words in it: "cookie-notice" is a notice, "layout with-sidebar" is a layout. An element that holds most of a page's
unlinked text is no such element, unless it holds comments.

Paths are numbers, made from the parent's number and the element's own label, so time and memory are linear in a page's length however
deep its elements stand.

Defined results: a null or empty html has an empty text; a page without url belongs to the host ""; unclosed and stray tags
are read as browsers would roughly read them; equal choices go to the deepest path, then to the smallest number; rows that repeat a page_id
get a row each; an empty table gives no rows; only page_id, url and html are read.
"""

from __future__ import annotations

import html as html_lib
import re
from collections import Counter
from collections.abc import Iterator

import pandas as pd
import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tupleforge.llm.common import give_back, in_batches, keep_table

#: A path is its host's if it is whole on so large a share of the pages that have the most frequent choice.
WHOLE = 0.9
#: Characters that bare text of a generic element must have more of to count, as labels and copyright lines stand there.
LABEL = 40
#: Kinds of elements.
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
_BLOCK = frozenset("address article aside blockquote body caption center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hgroup hr html li main menu nav ol p pre section summary table tbody td tfoot th thead title tr ul".split())
_CONTAINER = frozenset("article body center div main section td".split())
_GENERIC = frozenset("body center div section".split())
_SKIPPED = frozenset("aside button canvas dialog fieldset footer form head header iframe input label menu nav noscript object option select svg template textarea title audio video".split())
_ENDS_P, _PARAGRAPH = _BLOCK - {"body", "html", "head"}, frozenset({"p"})
_CLOSES = {"li": "li", "dd": "dd dt", "dt": "dd dt", "tr": "tr td th", "td": "td th", "th": "td th", "option": "option"}
_CLOSES = {tag: frozenset(ends.split()) for tag, ends in _CLOSES.items()}
_SCOPE = frozenset("ul ol dl table body article section div main td".split())
#: Nouns that name what isn't main text, first words that make any name one, words after a noun that don't change
#: what it names, and first words that say what an element has beside it.
_ASIDE_NOUNS = frozenset(
    "ad ads advert adverts advertisement adslot alert banner breadcrumb breadcrumbs comment comments commentlist consent contentinfo cookie cookies dialog discussion disqus "
    "footer form gdpr header login masthead menu menubar modal nav navbar navigation newsletter notice notices notification overlay pager pagination popup promo promotion "
    "replies reply respond search share sharing sidebar signup skip social sponsor subscribe subscription toolbar widget widgets".split()
)
_ASIDE_FIRST = frozenset("ad ads advert advertisement comment comments cookie promoted recommended related share sharing social sponsored".split())
_ABOUT_PLACE = frozenset("area bar block bottom box buttons col column container content group inner item left links list main outer panel primary right row secondary section slot text top trail wrap wrapper".split())
_BESIDE = frozenset("after before for has is js no not show with without".split())
_COMMENTS = frozenset("comment comments commentlist discussion disqus replies reply respond".split())
_TOKEN = re.compile(
    r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)"
    r"|<(?P<raw>script|style|noscript|template|svg|textarea|iframe)\b[^>]*(?:>.*?(?:</(?P=raw)\s*>|\Z)|\Z)"
    r"|<(?P<end>/?)(?P<tag>[a-zA-Z][^\s/>]*)(?P<attributes>(?:[^<>\"']|\"[^\"]*\"|'[^']*')*+|[^<>]*)>",
    re.DOTALL | re.IGNORECASE,
)
_ATTRIBUTE = re.compile(r"([a-zA-Z_:][-\w:.]*)\s*(?:=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?")
_DIGITS = re.compile(r"\d+")
_PARTS = re.compile(r"[a-z]+")
#: Share of a page's unlinked text from which a named element isn't left out.
MOST = 0.5


def host_of(url: Column) -> Column:
    return F.lower(F.regexp_extract(F.coalesce(url, F.lit("")), r"^[a-zA-Z][a-zA-Z0-9+.\-]*://(?:[^/?#@]*@)?([^/?#:]+)", 1))


class Node:
    """A path of a page: its number, the node above, its label, the containers' tag, and how what is left out is marked on it."""

    __slots__ = ("number", "above", "label", "tag", "depth", "text", "index")

    def __init__(self, number: int, above: Node | None, label: str, tag: str, depth: int, index: int):
        self.number, self.above, self.label, self.tag, self.depth, self.index = number, above, label, tag, depth, index
        self.text = 0.0


class Element:
    """An open element: its path, the innermost container's, and the number of the outermost marked element around it (0: none)."""

    __slots__ = ("tag", "node", "container", "mark")

    def __init__(self, tag: str, node: Node, container: Node, mark: int):
        self.tag, self.node, self.container, self.mark = tag, node, container, mark


class Block:
    """Text of one block: its innermost container, its characters, those in links, its tag, and the marked element around it."""

    __slots__ = ("container", "text", "links", "tag", "mark")

    def __init__(self, container: Node, text: str, links: int, tag: str, mark: int):
        self.container, self.text, self.links, self.tag, self.mark = container, text, links, tag, mark


def _attributes(source: str) -> dict[str, str]:
    return {m[1].lower(): html_lib.unescape(m[2] or m[3] or m[4] or "") for m in _ATTRIBUTE.finditer(source)} if source.strip(" /") else {}


#: Marks: never main text, and numbers from here on for elements that are left out by their names.
_NEVER, _NAMED = 1, 2


def _aside(name: str) -> set[str]:
    """What a class, id or role names, if that isn't main text."""
    words = _PARTS.findall(name.lower())
    if not words or words[0] in _BESIDE:
        return set()
    if words[0] in _ASIDE_FIRST:
        return {words[0]}
    while len(words) > 1 and words[-1] in _ABOUT_PLACE:
        words.pop()
    return {words[-1]} & _ASIDE_NOUNS


def _never(tag: str, attributes: dict[str, str], within_article: bool) -> bool:
    if tag == "header" and within_article:
        return False  # an article's own header holds its headline
    return tag in _SKIPPED or "hidden" in attributes or attributes.get("aria-hidden") == "true" or "display:none" in attributes.get("style", "").replace(" ", "").lower()


class Page:
    """A page's blocks in order, and its paths: each after the one above it."""

    def __init__(self, source: str):
        self.blocks: list[Block] = []
        self.nodes: list[Node] = []
        self._known: dict[int, Node] = {}
        self.comments: set[int] = set()
        self._read(source)
        self._unmark()

    def node(self, above: Node | None, label: str, tag: str) -> Node:
        number = xxhash.xxh3_64_intdigest(label, seed=above.number if above else 0)
        found = self._known.get(number)
        if found is None:
            found = self._known[number] = Node(number, above, label, tag, above.depth + 1 if above else 0, len(self.nodes))
            self.nodes.append(found)
        return found

    def _read(self, source: str) -> None:
        top = self.node(None, "", "body")
        stack = [Element("body", top, top, 0)]
        open_tags: Counter = Counter()
        pieces: list[str] = []
        link_chars = articles = 0
        named = _NAMED

        def flush() -> None:
            nonlocal link_chars
            if pieces:
                text = " ".join(html_lib.unescape("".join(pieces)).split())
                if text:
                    tag = next((e.tag for e in reversed(stack) if e.tag in _BLOCK), "body")
                    self.blocks.append(Block(stack[-1].container, text, min(link_chars, len(text)), tag, stack[-1].mark))
                pieces.clear()
            link_chars = 0

        def close(at: int) -> None:
            flush()
            while len(stack) > at:
                open_tags[stack.pop().tag] -= 1

        def text(piece: str) -> None:
            nonlocal link_chars
            if stack[-1].mark != _NEVER:
                pieces.append(piece)
                if open_tags["a"]:
                    link_chars += len(piece.strip())

        last = 0
        for token in _TOKEN.finditer(source):
            if token.start() > last:
                text(source[last : token.start()])
            last = token.end()
            tag = (token["tag"] or "").lower()
            if not tag or tag == "html":
                continue
            if tag == "br":
                text(" ")
                continue
            if token["end"]:
                if tag == "body":
                    close(1)
                if not open_tags[tag]:
                    continue
                inline = tag not in _BLOCK
                for at in range(len(stack) - 1, 0, -1):
                    if stack[at].tag == tag:
                        if inline:
                            open_tags[tag] -= 1
                            del stack[at]
                        else:
                            close(at)
                        break
                    if inline and stack[at].tag in _BLOCK or tag == "p" and stack[at].tag in _SCOPE:
                        break
                continue
            if tag == "body":
                close(1)
                body = self.node(None, "body", "body")
                stack[0] = Element("body", body, body, 0)
                continue
            if tag in _BLOCK:
                flush()
            ends = _CLOSES.get(tag, frozenset()) | (_PARAGRAPH if tag in _ENDS_P else frozenset())
            if any(open_tags[x] for x in ends):
                for at in range(len(stack) - 1, 0, -1):
                    if stack[at].tag in ends:
                        close(at)
                        if tag not in _CLOSES:
                            break
                    elif stack[at].tag in _SCOPE:
                        break
            if tag in _VOID or (token["attributes"] or "").endswith("/") and tag not in _BLOCK:
                continue
            attributes = _attributes(token["attributes"] or "")
            above = stack[-1]
            mark = above.mark
            if mark != _NEVER and _never(tag, attributes, open_tags["article"] + open_tags["main"] > 0):
                mark = _NEVER
            elif not mark and tag not in ("article", "main"):
                names = [*attributes.get("class", "").split(), attributes.get("id", ""), attributes.get("role", "")]
                if found := set().union(*map(_aside, names)):
                    mark, named = named, named + 1
                    if found & _COMMENTS:
                        self.comments.add(mark)
            open_tags[tag] += 1
            if tag in _BLOCK:
                node = self.node(above.node, tag + "".join(f".{_DIGITS.sub('#', c)}" for c in sorted(attributes.get("class", "").split())), tag)
                stack.append(Element(tag, node, node if tag in _CONTAINER else above.container, mark))
            else:
                stack.append(Element(tag, above.node, above.container, mark))
        if last < len(source):
            text(source[last:])
        flush()

    def _unmark(self) -> None:
        """Blocks that count: not marked, or in a named element that holds most of the page's unlinked text; if none does, all."""
        plain: Counter = Counter()
        for b in self.blocks:
            plain[b.mark] += len(b.text) - b.links
        most = {m for m, n in plain.items() if m >= _NAMED and m not in self.comments and n > MOST * plain.total()}
        counted = [b for b in self.blocks if not b.mark or b.mark in most]
        self.blocks = counted or [b for b in self.blocks if b.mark not in self.comments] or self.blocks

    def scored(self) -> list[Node]:
        """Containers' paths with their score, best first: all text below them, without what is mostly links, and a bonus for tags
        made for main text; of equal ones the deepest."""
        worth = [max(0, len(b.text) - 2 * b.links - (LABEL if b.tag in _GENERIC else 0)) for b in self.blocks]
        if not any(worth):
            worth = [len(b.text) for b in self.blocks]
        held: dict[int, bool] = {}
        for node in self.nodes:
            node.text = 0.0
        for b, w in zip(self.blocks, worth, strict=True):
            b.container.text += w
            held[b.container.index] = True
        for node in reversed(self.nodes):  # a path comes after the one above it
            if node.above is not None and node.index in held:
                node.above.text += node.text
                held[node.above.index] = True
        found = [n for n in self.nodes if n.index in held and (n.tag in _CONTAINER or n.above is None)]
        for n in found:
            n.text *= 1.5 if n.tag in ("article", "main") else 1.0
        return sorted(found, key=lambda n: (-n.text, -n.depth, n.number))

    def extracted(self, number: int | None) -> tuple[str, str]:
        """The main text from elements on a path, or from the page's best path if it has none there; and the path used."""
        node = self._known.get(number) if number is not None else None
        text = self._below(node) if node else ""
        if not text and self.blocks:
            node = self.scored()[0]
            text = self._below(node)
        labels = []
        while node is not None:
            labels.append(node.label)
            node = node.above
        return text, "/".join(reversed(labels)) if text else ""

    def _below(self, top: Node) -> str:
        inside = bytearray(len(self.nodes))
        inside[top.index] = 1
        for node in self.nodes[top.index + 1 :]:
            inside[node.index] = node.above is not None and inside[node.above.index]
        return " ".join(b.text for b in self.blocks if inside[b.container.index])


def _signed(number: int) -> int:
    return number - (1 << 64) if number >> 63 else number


def _votes(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for frame in batches:
        rows = []
        for host, source in zip(frame["host"], frame["html"], strict=True):
            ranked = Page(source).scored() if isinstance(source, str) else []
            for i, node in enumerate(ranked):
                chain, above = [], node
                while i == 0 and above is not None:
                    chain.append(_signed(above.number))
                    above = above.above
                rows.append((host, _signed(node.number), node.depth, int(i == 0), int(node.text == ranked[0].text), chain or None))
        yield pd.DataFrame(rows, columns=["host", "path", "depth", "chosen", "whole", "chain"])
    give_back()


def winning_paths(pages: DataFrame) -> DataFrame:
    """(host, path): the path of each host; votes are whole numbers, so the order of adding doesn't matter."""
    votes = pages.select(host_of(F.col("url")).alias("host"), "html").mapInPandas(_votes, "host string, path long, depth int, chosen long, whole long, chain array<long>")
    added = keep_table(votes.groupBy("host", "path").agg(F.max("depth").alias("depth"), F.sum("chosen").alias("chosen"), F.sum("whole").alias("whole"), F.count(F.lit(1)).alias("n"), F.max("chain").alias("chain")))
    # The most frequent choice of each host, with the paths from it upward.
    top = added.filter("chosen > 0").groupBy("host").agg(F.max(F.struct("chosen", "depth", (-F.col("path")).alias("less"), "n", "chain")).alias("top"))
    upward = top.select("host", F.col("top.n").alias("top_n"), F.posexplode("top.chain").alias("up", "path"))
    candidates = upward.join(added.select("host", "path", "whole"), ["host", "path"])
    fits = F.col("whole") >= WHOLE * F.col("top_n")
    nearest = candidates.filter(fits | (F.col("up") == 0)).groupBy("host").agg(F.max(F.struct(fits.alias("fits"), (-F.col("up")).alias("near"), "path")).alias("best"))
    return nearest.select("host", F.col("best.path").alias("path"))


def _extracted(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for frame in batches:
        found = [Page(s).extracted(None if pd.isna(p) else int(p) % (1 << 64)) if isinstance(s, str) else ("", "") for s, p in zip(frame["html"], frame["path"], strict=True)]
        yield frame[["page_id", "url"]].assign(text=[t for t, _ in found], path=[p for _, p in found])
    give_back()


def extract_pages(pages: DataFrame) -> DataFrame:
    """Per page: page_id, url, its main text, and the path that it was taken from."""
    winners = keep_table(winning_paths(in_batches(pages))).withColumn("path", F.col("path").cast("string"))  # beside nulls pandas would round numbers
    with_path = pages.select(F.col("page_id").cast("string").alias("page_id"), "url", "html", host_of(F.col("url")).alias("host")).join(winners, "host", "left")
    return with_path.select("page_id", "url", "html", "path").mapInPandas(_extracted, "page_id string, url string, text string, path string").withColumn("page_id", F.col("page_id").cast("long"))
