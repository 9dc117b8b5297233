"""Main-text extraction with site style trees.

The whole DOMs of one host are merged by element path (tag, and normalised class, id and role), whatever the elements are
called.  A node of the merged tree has the entropy of its content (text of the whole branch) and of its presentation (sequence
of child elements) over the host's distinct pages, each divided by the logarithm of the number of pages that have the node; its
importance is the larger.  A branch of low importance is template and is removed from every page of the host.  Of what the
tree leaves, branches that their element or their names tell to be navigation, notice, advert, form or reader comment go too:
these differ from page to page, or their host has too few pages.  What stays of the page's article (or main part, or body) is
its text.

Inside an article the tree has less say: headings, paragraphs, lists, tables and quotations stay, and other branches of low
importance go only where the page has the content that repeats.  Names have less say there as well: a section that is called
search, legal, alert or discussion is a section of the article.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from html import unescape

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Workspace

NAME = re.compile(r"/?([a-zA-Z][^\s/>]*+)")
TAG_END = re.compile(r"(?:[^>\"']++|\"[^\"]*+\"|'[^']*+')*+>")
ATTRIBUTE = re.compile(r"""(?<![\w-])(class|id|role|hidden|aria-hidden|style)\b(?:\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+))?""", re.I)
# fixed values: element names of HTML by their kind
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title xmp noframes noembed iframe noscript".split())
DROP = frozenset("head script style textarea title xmp noframes noembed iframe noscript template svg math canvas object audio video nav header footer aside form button select option input label fieldset dialog menu".split())
BLOCK = frozenset("address article blockquote body center dd details dir div dl dt fieldset figcaption figure h1 h2 h3 h4 h5 h6 hgroup hr html li main ol p pre section summary table tbody td tfoot th thead tr ul caption".split())
#: Elements that are never shown: no part of the tree.
UNSHOWN = frozenset("head script style textarea title xmp noframes noembed iframe noscript template svg math canvas object audio video".split())
#: Elements that hold text of their own, which importance doesn't remove (lists and tables: inside articles).
TEXT = frozenset("h1 h2 h3 h4 h5 h6 p blockquote pre figure figcaption b i em strong a span u s small sub sup code q cite br wbr hr abbr mark time address".split())
ROWS = frozenset("ul ol li dl dt dd table tbody thead tfoot tr td th caption".split())
FRAMES = frozenset("#root html body main article".split())
CLOSES_P = BLOCK - frozenset("td th tr tbody thead tfoot caption li dd dt body html".split()) | {"nav", "header", "footer", "aside", "form", "menu"}
#: Elements that a start tag of the key closes when it stands open inside the nearest of the second set.
CLOSES = {"li": ({"li"}, {"ul", "ol", "menu"}), "dd": ({"dd", "dt"}, {"dl"}), "dt": ({"dd", "dt"}, {"dl"}), "tr": ({"tr", "td", "th"}, {"table"}), "td": ({"td", "th"}, {"tr", "table"}), "th": ({"td", "th"}, {"tr", "table"}), "option": ({"option"}, {"select"})}
#: Words of class, id or role that name a branch as something else than the article: anywhere, and outside articles only.
ANYWHERE = "ads? adverts? advertisements? advertising adsense sponsor(?:ed|s)? promo(?:tion|s)? banner sidebar menu submenu nav navbar navigation breadcrumbs? footer masthead topbar toolbar cookies? consent gdpr notices? popup modal overlay newsletter subscribe subscription share sharing social related recommend(?:ed|ations)? comments? commentlist comment-list respond replies reply disqus pagination pager contentinfo"
OUTSIDE = "side header alert signup login discussion widgets? skip complementary search tags tagcloud legal copyright disclaimer hidden"
OTHER_INSIDE = re.compile(f"^(?:{ANYWHERE.replace(' ', '|')})$")
OTHER = re.compile(f"^(?:{f'{ANYWHERE} {OUTSIDE}'.replace(' ', '|')})$")
WORDS = re.compile(r"[a-z]+")
COMMENTISH = re.compile(r"\bcomments?\b|\bcommentlist\b|\breplies\b")
SPACE = re.compile(r"\s+")


class Node:
    __slots__ = ("tag", "name", "parts", "out", "other")

    def __init__(self, tag: str, name: str, other: bool):
        self.tag, self.name, self.other, self.out = tag, name, other, False
        self.parts: list = []  # texts and nodes in order


def attributes(raw: str, inside: bool = False) -> tuple[str, bool]:
    """Normalised class, id and role, and whether they (or a hidden mark) name the branch as no article; inside: of one."""
    names, other = [], False
    known = OTHER_INSIDE if inside else OTHER
    for key, value in ATTRIBUTE.findall(raw):
        key, value = key.lower(), value.strip("\"'").lower()
        if key in ("hidden",) or key == "aria-hidden" and value == "true" or key == "style" and "display:none" in value.replace(" ", ""):
            other = other or key != "aria-hidden"
        elif key in ("class", "id", "role"):
            names.append(re.sub(r"\d+", "#", value))
            for token in value.split():
                words = WORDS.findall(token)
                if known.match(token) or COMMENTISH.search(" ".join(words)) or words and (known.match(words[0]) or known.match(words[-1])) and not {"content", "body", "text", "title", "article", "entry", "post", "main"} & set(words):
                    other = True
    return ".".join(names), other


class Stack:
    """Open elements; the last open one of a tag or kind is found at once, however deep the page is nested."""

    def __init__(self, root: Node):
        self.nodes, self.at = [root], {}

    def last(self, kind: str) -> int:
        found = self.at.get(kind)
        return found[-1] if found else 0

    def kinds(self, tag: str) -> tuple[str, ...]:
        return (tag, "#block") if tag in BLOCK or tag in DROP else (tag,)

    def push(self, node: Node) -> None:
        for k in self.kinds(node.tag):
            self.at.setdefault(k, []).append(len(self.nodes))
        self.nodes.append(node)

    def cut(self, i: int) -> None:
        while len(self.nodes) > i:
            for k in self.kinds(self.nodes.pop().tag):
                self.at[k].pop()


RAW_ENDS = {tag: re.compile(rf"</{tag}\s*+>", re.I) for tag in RAW}


def parse(html: str) -> Node:
    """A tolerant tree of the whole page: end tags close the nearest element of their name, paragraphs and items end where HTML
    says, what is left open ends with the page, and a tag without end is markup to the end of the page.

    Each character is looked at a bounded number of times: after a quote that is never closed, tags end at the next >.
    """
    root = Node("#root", "", False)
    open_ = Stack(root)
    at, n, plain = 0, len(html), False
    while at < n:
        begin = html.find("<", at)
        here = open_.nodes[-1].parts
        if begin < 0:
            here.append(html[at:])
            break
        if begin > at:
            here.append(html[at:begin])
        if html.startswith("<!--", begin):
            end = html.find("-->", begin + 4)
            at = n if end < 0 else end + 3
            continue
        m = NAME.match(html, begin + 1)
        if not m:
            if html[begin + 1 : begin + 2] in ("!", "?"):
                end = html.find(">", begin)
                at = n if end < 0 else end + 1
            else:
                here.append("<")
                at = begin + 1
            continue
        if not plain:
            end = TAG_END.match(html, m.end())
            at = end.end() if end else 0
            plain = not end
        if plain:
            at = html.find(">", m.end()) + 1
            if not at:
                break
        raw, tag = html[m.end() : at - 1], m[1].lower()
        if html[begin + 1] == "/":
            if tag == "br":
                here.append(" ")
                continue
            i = open_.last(tag)
            wall = max(open_.last("td"), open_.last("th"), open_.last("table"))
            if i and (i >= wall or tag in ("tr", "table", "tbody", "body", "html", "div", "section", "article", "main")):
                open_.cut(i)
            continue
        if tag in ("br", "wbr", "hr"):
            here.append(" " if tag == "br" else "" if tag == "wbr" else Node("hr", "hr", False))
            continue
        if tag in CLOSES_P or tag == "p":
            i = open_.last("p")
            if i and i == open_.last("#block"):
                open_.cut(i)
        if tag in CLOSES:
            ends, walls = CLOSES[tag]
            i, wall = max(map(open_.last, ends)), max(map(open_.last, walls))
            if i > wall:
                open_.cut(min(x for x in map(open_.last, ends) if x > wall))
        names, other = attributes(raw, bool(open_.last("article"))) if raw.strip("/ ") else ("", False)
        if tag in ("body", "html", "main"):
            other = False
        node = Node(tag, f"{tag}.{names}" if names else tag, other or tag in DROP)
        open_.nodes[-1].parts.append(node)
        if tag in RAW:
            end = RAW_ENDS[tag].search(html, at)
            node.parts.append("")
            at = end.end() if end else n
        elif tag not in VOID and not raw.endswith("/"):
            open_.push(node)
    uncover(root)
    return root


def uncover(root: Node) -> None:
    """If every article (or main part) lies in branches that names would remove, what holds them is a frame, whatever it is
    called, unless it holds comments or is an element that never holds an article."""
    for tag in ("main", "article"):
        held: list[list[Node]] = []
        stack: list[tuple[Node, tuple | None]] = [(root, None)]
        while stack:
            node, above = stack.pop()
            for p in node.parts:
                if not isinstance(p, str):
                    chain = (p, above) if p.other else above  # removed branches around p, the nearest first
                    if p.tag == tag:
                        if chain is None:
                            held = []
                            stack.clear()
                            break
                        held.append(chain)
                    stack.append((p, chain))
            else:
                continue
            break
        told: dict[int, bool] = {}  # whether a removed branch and all around it are frames
        for chain in held:
            walked = []
            while chain is not None and id(chain) not in told:
                walked.append(chain)
                chain = chain[1]
            frame = chain is None or told[id(chain)]
            for x in reversed(walked):
                frame = told[id(x)] = frame and x[0].tag != tag and x[0].tag not in DROP and not COMMENTISH.search(x[0].name)
                if frame:
                    x[0].other = False


def fold(h: int, x: str | int) -> int:
    return xxhash.xxh3_64_intdigest(x if isinstance(x, str) else x.to_bytes(8, "little"), seed=h)


def signed(h: int) -> int:
    return h - (h >> 63 << 64)


def squeeze(text: str) -> str:
    return SPACE.sub(" ", unescape(text)).strip()


def removable(node: Node) -> bool:
    return node.tag not in TEXT and node.tag not in FRAMES


def branch_stats(root: Node) -> list[tuple[int, int, int]]:
    """(path, content, presentation) hashes of every element of the whole page that may be removed.

    Elements of one path on a page are merged, so each path comes once: its content is that of all of them in order.
    """
    merged: dict[int, list] = {}
    frames = [[root, 1, 0, 0, 0]]  # node, path, next part, content, presentation
    while frames:
        f = frames[-1]
        if f[2] < len(f[0].parts):
            p = f[0].parts[f[2]]
            f[2] += 1
            if isinstance(p, str):
                s = squeeze(p)
                if s:
                    f[3] = fold(f[3], s)
            elif p.tag not in UNSHOWN:
                f[4] = fold(f[4], p.name)
                frames.append([p, fold(f[1], p.name), 0, 0, 0])
        else:
            frames.pop()
            if frames:
                frames[-1][3] = fold(frames[-1][3], f[3])
            if removable(f[0]):
                held = merged.setdefault(f[1], [0, 0])
                held[0], held[1] = fold(held[0], f[3]), fold(held[1], f[4])
    return [(signed(k), signed(c), signed(s)) for k, (c, s) in merged.items()]


def articles(root: Node) -> list[Node]:
    """The page's articles outside removed branches; without one, its main parts; without one, the page."""
    found: dict[str, list[Node]] = {"article": [], "main": []}
    stack: list[tuple[Node, frozenset]] = [(root, frozenset())]
    while stack:
        node, inside = stack.pop()
        kind = "main" if node.tag == "main" or ".main" in f".{node.name.split('.', 1)[-1]}." and "role" in node.name else node.tag
        if kind in found and kind not in inside:
            found[kind].append(node)
            inside = inside | {kind}
        stack += [(p, inside) for p in reversed(node.parts) if not isinstance(p, str) and not p.other and not p.out]
    return found["article"] or found["main"] or [root]


def main_text(root: Node) -> str:
    blocks: list[str] = []
    now: list[str] = []

    def flush() -> None:
        s = squeeze("".join(now))
        if s:
            blocks.append(s)
        now.clear()

    for part in articles(root):
        flush()
        stack: list = [iter(part.parts)]
        ends = [True]  # whether a block ends with the element
        while stack:
            p = next(stack[-1], None)
            if p is None:
                stack.pop()
                if ends.pop():
                    flush()
            elif isinstance(p, str):
                now.append(p)
            elif p.other or p.out:
                if p.tag in BLOCK or p.tag in CLOSES_P:
                    flush()
            else:
                if p.tag in BLOCK:
                    flush()
                stack.append(iter(p.parts))
                ends.append(p.tag in BLOCK)
    return "\n\n".join(blocks)


def mark(root: Node, low: dict[int, int]) -> int:
    """Marks the branches whose path is in low, which gives the content that repeats there; how many were marked."""
    stack, n, own, frames = [(root, 1, False)], 0, None, holders(root)
    while stack:
        node, path, inside = stack.pop()
        for p in node.parts:
            if isinstance(p, str) or p.tag in UNSHOWN:
                continue
            below = fold(path, p.name)
            key = signed(below)
            if key in low and removable(p) and not (inside and p.tag in ROWS):
                if inside and own is None:
                    own = {k: c for k, c, _ in branch_stats(root)}
                if id(p) not in frames and (not inside or own[key] == low[key]):
                    p.out = True
                    n += 1
                    continue
            stack.append((p, below, inside or p.tag == "article" and not p.other))
    return n


def holders(root: Node) -> set[int]:
    """Identities of the elements that hold an article or main part."""
    above: dict[int, Node] = {}
    out: set[int] = set()
    stack = [root]
    while stack:
        node = stack.pop()
        for p in node.parts:
            if not isinstance(p, str):
                above[id(p)] = node
                stack.append(p)
                if p.tag in ("article", "main") and not p.other:
                    x = node
                    while x is not None and id(x) not in out:
                        out.add(id(x))
                        x = above.get(id(x))
    return out


def unnamed(root: Node) -> None:
    """Takes back what names and elements say, but for elements that are never shown."""
    stack = [root]
    while stack:
        for p in stack.pop().parts:
            if not isinstance(p, str):
                p.other = p.tag in UNSHOWN
                stack.append(p)


def extract(pages: DataFrame, threshold: float = 0.2, min_pages: int = 8, names: bool = True, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """(id, url, text, n_chars, n_template) of every page: the main text of the whole html, and how many branches of the page
    the tree removed.

    A branch goes if at least min_pages distinct pages of its host have it and its importance is under threshold; a page's
    own article element, main part and body never go, nor what holds them, and copies of one html count once.  With names
    False, the tree alone decides what of the shown page goes.  Null or empty html gives an empty text; a null url (or one
    without host) belongs to a site of its own kind; equal rows give equal rows; an empty table no row.  Other columns aren't
    looked at.  Counts are summed by (host, branch, content), so a host of any size is spread.
    """
    ws = Workspace(pages.sparkSession, "html")
    host = F.coalesce(F.lower(F.regexp_extract(F.col(url_col).cast("string"), r"^[a-zA-Z][a-zA-Z0-9+.\-]*://([^/?#]*)", 1)), F.lit(""))
    own = pages.select(F.col(id_col).alias("id"), F.col(url_col).cast("string").alias("url"), F.coalesce(F.col(html_col).cast("string"), F.lit("")).alias("html"), host.alias("host"))
    low = low_branches(own, ws, threshold, min_pages)

    def texts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo in range(0, b.num_rows, 256):
                part = b.slice(lo, 256)
                out, marked = [], []
                for html, gone in zip(part.column(2).to_pylist(), part.column(3).to_pylist(), strict=True):
                    root = parse(html)
                    if not names:
                        unnamed(root)
                    marked.append(mark(root, {x["path"]: x["content"] for x in gone}) if gone else 0)
                    out.append(main_text(root) if names else whole_text(root))
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(out, pa.string()), pa.array([len(x) for x in out], pa.int64()), pa.array(marked, pa.int64())], names=["id", "url", "text", "n_chars", "n_template"])

    kind = pages.schema[id_col].dataType.simpleString()
    joined = own.join(low, "host", "left").select("id", "url", "html", "low")
    return joined.mapInArrow(texts, f"id {kind}, url string, text string, n_chars long, n_template long").withColumnRenamed("id", id_col)


def whole_text(root: Node) -> str:
    """Text of all that is left of the page."""
    stack = [root]
    while stack:
        for p in stack.pop().parts:
            if not isinstance(p, str):
                if p.tag in ("article", "main"):
                    p.tag = "section"
                stack.append(p)
    return main_text(root)


def importance(seen: DataFrame) -> DataFrame:
    """(host, path, pages, content, shape, common) from counts n by (host, path, content, shape): both entropies over the
    logarithm of pages (1 for a single page), and the most frequent content, the least of equals."""

    def entropy(column: str) -> DataFrame:
        per = seen.groupBy("host", "path", column).agg(F.sum("n").alias("n"))
        most = [F.max(F.struct("n", (-F.col(column)).alias("back"))).alias("most")] if column == "content" else []
        per = per.groupBy("host", "path").agg(F.sum("n").alias("pages"), F.sum(F.col("n") * F.log("n")).alias("t"), *most)
        own = F.coalesce(F.try_divide(F.log("pages") - F.col("t") / F.col("pages"), F.log("pages")), F.lit(1.0))
        return per.select("host", "path", "pages", own.alias(column), *[(-F.col("most.back")).alias("common") for _ in most])

    return entropy("content").join(entropy("shape").drop("pages"), ["host", "path"])


def low_branches(own: DataFrame, ws: Workspace, threshold: float, min_pages: int) -> DataFrame:
    """(host, low): for each host the branches of low importance, as (path, content that repeats)."""

    def stats(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo in range(0, b.num_rows, 256):
                part = b.slice(lo, 256)
                rows, lists = [], []
                for i, html in enumerate(part.column(1).to_pylist()):
                    s = branch_stats(parse(html))
                    rows += [i] * len(s)
                    lists += s
                cols = [pa.array([x[k] for x in lists], pa.int64()) for k in range(3)]
                yield pa.RecordBatch.from_arrays([part.column(0).take(pa.array(rows, pa.int64())), *cols, part.column(2).take(pa.array(rows, pa.int64()))], names=["host", "path", "content", "shape", "page"])

    seen = own.select("host", "html", F.xxhash64("html").alias("page")).mapInArrow(stats, "host string, path long, content long, shape long, page long")
    # one count for each distinct page of a host, whatever the number of its copies
    seen = ws.save(seen.groupBy("host", "path", "content", "shape", "page").agg(F.lit(1).alias("one")).groupBy("host", "path", "content", "shape").agg(F.count("*").alias("n")), "branches")
    nodes = importance(seen).where(f"pages >= {int(min_pages)}").where(F.greatest("content", "shape") < threshold)
    return ws.save(nodes.groupBy("host").agg(F.collect_list(F.struct("path", F.col("common").alias("content"))).alias("low")), "low")
