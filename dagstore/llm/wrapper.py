"""HTML extraction by wrapper induction.

Pages of one host are parsed into DOM trees, in which runs of equal siblings are one repeated node.
A bounded sample of each host's different pages is aligned by simple tree matching; blocks that
align and carry the same text in some of them are proposed, and those that nearly all different
pages of the host hold at that path become its template. A page's content is the text of the
other blocks within the main region, without elements that never are content (menus, forms,
scripts, notices, adverts, comments). Hosts with too few different pages have an empty template.

Defined results: a null or empty html gives an empty text; a null url, or one without a host,
belongs to the host ``; broken markup is repaired as browsers do for paragraphs and list items;
pages of any length are parsed whole; repeated rows give repeated results; an empty table gives an
empty result.
"""

from __future__ import annotations

import html
import json
import re
from bisect import bisect_left
from collections import Counter, deque

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..scratch import Scratch
from .url_reputation import with_host

#: Different pages of a host that are aligned to propose blocks; a bound on what one task gathers of a host.
SAMPLE = 8  # two of these propose a block: one that 80 % of the pages hold is missed less than once in 10,000
#: Different pages that a host must have before a template is trusted, and the share of all of them that must hold a constant block.
LEAST_PAGES = 4
AGREE = 0.8
#: Levels of a tree that are aligned; blocks below count as blocks of the node on that level.
DEEPEST = 80
#: Hosts up to which templates are broadcast (some kB each); beyond, pages are salted and joined by shuffle.
BROADCAST_HOSTS = 10_000
SALT = 32

# Element names.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript iframe template".split())
BLOCK = frozenset("address article aside blockquote body center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr html li main nav ol p pre section table tbody td tfoot th thead tr ul".split())
NEVER = frozenset("script style noscript template iframe svg canvas object nav footer aside form button select option input textarea label dialog head title menu".split())
HEADINGS = frozenset(("h1", "h2", "h3"))
CLOSES_P = BLOCK - {"body", "html"}
CLOSES_SAME = (("li", ("ul", "ol", "menu")), ("dt", ("dl",)), ("dd", ("dl",)), ("tr", ("table", "tbody", "thead", "tfoot")), ("td", ("tr",)), ("th", ("tr",)), ("option", ("select",)))
RAW_END = {t: re.compile(rf"</{t}\s*>", re.I) for t in RAW}
# Words in class, id or role that mark what is not content.
MARKS = re.compile(
    r"(?:^|[\s_-])(?:ad|ads|advert\w*|adverts|banner|sponsor\w*|promo\w*|cookie\w*|consent|notice\w*|alert|popup|modal|newsletter|subscribe|sidebar|side|"
    r"menu|nav\w*|breadcrumb\w*|masthead|footer|comment\w*|disqus|replies|respond|share|sharing|social|related|recommend\w*|widget|pagination|pager|search|login|signup|hidden|copyright)(?:$|[\s_-])",
    re.I,
)

_TOP = re.compile(r"(?:^|[\s_-])header(?:$|[\s_-])", re.I)
_NAME = re.compile(r"</?[a-zA-Z][^\s/>]*")
_ATTR = re.compile(r"([a-zA-Z-]+)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>\"']+))|\b(hidden)\b")


class Node:
    __slots__ = ("tag", "kind", "children", "skip", "main", "top")

    def __init__(self, tag: str, attrs: str = ""):
        self.tag, self.children = tag, []
        found = {m[1].lower(): m[2] or m[3] or m[4] or "" for m in _ATTR.finditer(attrs) if m[1]} if attrs else {}
        marks = f"{found.get('class', '')} {found.get('id', '')} {found.get('role', '')}".strip()
        hidden = attrs and (re.search(r"\shidden(?:\s|=|/|$)", attrs) or "display:none" in found.get("style", "").replace(" ", "").lower() or found.get("aria-hidden") == "true")
        self.skip = tag in NEVER or bool(hidden) or bool(marks and tag not in ("body", "html", "article", "main") and MARKS.search(marks))
        self.top = tag == "header" or bool(_TOP.search(marks))
        self.main = tag in ("article", "main") or found.get("role") == "main" or found.get("itemprop") == "articleBody"
        self.kind = f"{tag}.{'.'.join(sorted(found.get('class', '').split()))}"


class Scanner:
    """The tags of a text. Every quote and every > is looked at a bounded number of times, whatever is left open."""

    def __init__(self, text: str):
        self.text, self.marks, self.last = text, [m.start() for m in re.finditer("[>\"']", text)], text.rfind(">")
        self.mate, seen = [-1] * len(self.marks), {}
        for k in range(len(self.marks) - 1, -1, -1):  # the next equal quote
            c = text[self.marks[k]]
            self.mate[k] = seen.get(c, -1)
            seen[c] = k
        self.dead: set[int] = set()  # from these marks on, outside quotes, no > is left outside quotes

    def close(self, start: int) -> int:
        """Place of the > that ends the tag whose attributes begin at start, or -1."""
        k, been = bisect_left(self.marks, start), []
        while k < len(self.marks) and k not in self.dead:
            if self.text[self.marks[k]] == ">":
                return self.marks[k]
            been.append(k)
            k = self.mate[k] + 1 if self.mate[k] >= 0 else len(self.marks)
        self.dead.update(been)
        return -1

    def tag(self, at: int) -> tuple[int, int, str, bool, str]:
        """Start and end of the next tag from `at`, its name, whether it closes, its attributes. Comments have no name; a < that begins no tag is text."""
        text, start = self.text, self.text.find("<", at)
        while start >= 0:
            if text.startswith("<!--", start):
                end = text.find("-->", start + 4)
                return start, len(text) if end < 0 else end + 3, "", False, ""
            if text.startswith(("<!", "<?"), start):
                if start < self.last:
                    return start, text.find(">", start) + 1, "", False, ""
            elif name := _NAME.match(text, start):
                close = self.close(name.end())
                if close >= 0:
                    return start, close + 1, name[0].lstrip("</").lower(), text[start + 1] == "/", text[name.end() : close]
            start = text.find("<", start + 1)
        return len(text), len(text), "", False, ""


def parse(text: str) -> Node:
    """A DOM tree; text nodes are plain strings with references decoded."""
    root, scanner = Node("html"), Scanner(text)
    stack, at = [root], 0
    opened: Counter[str] = Counter()  # how many elements of a name are open

    def close(k: int) -> None:
        for x in stack[k:]:
            opened[x.tag] -= 1
        del stack[k:]

    while at < len(text):
        start, end, tag, closing, attrs = scanner.tag(at)
        if start > at:
            stack[-1].children.append(html.unescape(text[at:start]))
        at = end
        if tag:
            at = _place(text, tag, closing, attrs, at, stack, opened, close) or at
    return root


def _place(text: str, tag: str, closing: bool, attrs: str, at: int, stack: list[Node], opened: Counter, close) -> int | None:
    """Puts a tag into the tree; returns where to go on, if not behind the tag."""
    if closing:
        for k in range(len(stack) - 1, 0, -1) if opened[tag] else ():
            if stack[k].tag == tag:
                close(k)
                break
        return None
    if tag == "html":
        return None
    if tag in CLOSES_P and opened["p"]:
        k = next(i for i in range(len(stack) - 1, 0, -1) if stack[i].tag == "p")
        # a paragraph ends where a block begins, but not through a table cell or the like
        if not any(s.tag in BLOCK and s.tag != "p" for s in stack[k + 1 :]):
            close(k)
    for same, stop in CLOSES_SAME:
        if opened[same] and (tag == same or (tag in ("dt", "dd") and same in ("dt", "dd")) or (tag in ("td", "th") and same in ("td", "th"))):
            for i in range(len(stack) - 1, 0, -1):
                if stack[i].tag in stop:
                    break
                if stack[i].tag == same:
                    close(i)
                    break
    node = Node(tag, attrs)
    stack[-1].children.append(node)
    if tag in RAW:
        end = RAW_END[tag].search(text, at)
        if tag in ("textarea", "title"):
            node.children.append(html.unescape(text[at : end.start() if end else len(text)]))
        return end.end() if end else len(text)
    if tag not in VOID and not attrs.endswith("/"):
        stack.append(node)
        opened[tag] += 1
    return None


def below(path: str, node: Node, depth: int) -> str:
    """Path of a node on a level; it ends at the deepest one that is aligned."""
    return path if node.tag == "html" or depth > DEEPEST else f"{path}/{node.kind}"


def squeeze(text: str) -> str:
    return " ".join(text.split())


def blocks(node: Node, at: str = "", depth: int = 0) -> list[tuple[str, str]]:
    """(path, text) of every block of a tree below path `at` in page order, without elements that never are content.

    Of a header inside a main region only the headings count; other headers are left out.
    """
    out: list[tuple[str, str]] = []
    line: list[str] = []

    def flush(path: str) -> None:
        if line:
            text = squeeze("".join(line))
            line.clear()
            if text:
                out.append((path, text))

    todo: list = [(node, at, depth, False, False)]  # an own stack: broken pages nest deeply
    while todo:
        item, path, depth, leaving, only = todo.pop()
        if isinstance(item, str):
            if not only:
                line.append(item)
        elif leaving:
            flush(path)
        elif not item.skip:
            if item.tag == "br":
                line.append(" ")
                continue
            here, level = path, depth
            if item.tag in BLOCK:
                flush(path)
                level += item.tag != "html"
                here = below(path, item, level)
                todo.append((item, here, level, True, False))
            elif item.tag == "img":
                continue
            only = (only or item.top) and item.tag not in HEADINGS
            for child in reversed(item.children if node.main or not item.top else []):
                todo.append((child, here, level, False, only))
    flush(at)
    return out


def region(root: Node) -> list[tuple[Node, str, int]]:
    """The main regions of a page with the paths and levels they lie in: outermost article or main elements, else the whole body."""
    found, todo = [], [(root, "", 0)]
    while todo:
        node, path, depth = todo.pop()
        if node.main and not node.skip:
            found.append((node, path, depth))
        elif not node.skip:
            level = depth + (node.tag in BLOCK and node.tag != "html")
            here = below(path, node, level) if node.tag in BLOCK else path
            todo.extend((c, here, level) for c in reversed(node.children) if isinstance(c, Node))
    return found or [(root, "", 0)]


def content(page: str) -> list[tuple[str, str]]:
    return [b for node, path, depth in region(parse(page)) for b in blocks(node, path, depth)]


class Shape:
    """A tree for alignment: block elements only, siblings of one kind as one, (path, text) of a node's blocks gathered."""

    __slots__ = ("kind", "texts", "children", "path")

    def __init__(self, kind: str, path: str):
        self.kind, self.path, self.texts, self.children = kind, path, [], {}


def shape(root: Node) -> Shape:
    top = Shape("html", "")
    at = {"": top}
    todo = deque([(root, top, 0)])
    while todo:
        node, into, depth = todo.popleft()
        for child in node.children:
            if isinstance(child, str) or child.skip:
                continue
            if child.tag in BLOCK and child.tag != "html" and depth < DEEPEST:
                own = into.children.get(child.kind)
                if own is None:
                    own = into.children[child.kind] = Shape(child.kind, f"{into.path}/{child.kind}")
                    at[own.path] = own
                todo.append((child, own, depth + 1))
            elif depth < DEEPEST:
                todo.append((child, into, depth))
    for node, path, depth in region(root):
        for b in blocks(node, path, depth):
            place = b[0]
            while place not in at:
                place = place.rpartition("/")[0]
            at[place].texts.append(b)
    return top


def match(a: Shape, b: Shape) -> tuple[int, list[tuple[Shape, Shape]]]:
    """Simple tree matching: the largest number of nodes that correspond in order, equal kinds only, and these nodes.

    Siblings differ in kind, so each has one possible partner, and the best selection in order is a heaviest
    increasing subsequence of the partners' places: time grows as the children times their logarithm.
    """
    if a.kind != b.kind:
        return 0, []
    place = {kind: j for j, kind in enumerate(b.children)}
    best = [(0, None)] * (len(place) + 1)  # a Fenwick tree of the heaviest chains by the place of their last partner
    top: tuple = (0, None)
    for kind, x in a.children.items():
        j = place.get(kind)
        if j is None:
            continue
        weight, below_them = match(x, b.children[kind])
        before, k = (0, None), j
        while k > 0:
            if best[k][0] > before[0]:
                before = best[k]
            k -= k & -k
        chain = (before[0] + weight, (below_them, before[1]))
        if chain[0] > top[0]:
            top = chain
        k = j + 1
        while k < len(best):
            if chain[0] > best[k][0]:
                best[k] = chain
            k += k & -k
    pairs, link = [(a, b)], top[1]
    while link:
        pairs += link[0]
        link = link[1]
    return top[0] + 1, pairs


def induce(pages: list[str]) -> list[tuple[str, str]]:
    """Blocks (path, text) that may be template: those that two or more of the pages hold at aligned nodes."""
    shapes = [shape(parse(p)) for p in pages]
    if len(shapes) < LEAST_PAGES:
        return []
    out: set[tuple[str, str]] = set()
    for k, seed in enumerate(shapes):
        for s in shapes[k + 1 :]:
            for x, y in match(seed, s)[1]:
                out |= set(x.texts) & set(y.texts)
    return sorted(out)


def extract(page: str, template: frozenset[tuple[str, str]]) -> str:
    """Main text of a page: blocks joined by an empty line, without those that the template holds at their path."""
    if not page:
        return ""
    found = content(page)
    varying = [b for b in found if b not in template]
    return "\n\n".join(t for _, t in varying or found)  # a host whose pages all repeat one article still has that article


def _induce(pdf: pd.DataFrame) -> pd.DataFrame:
    pages = [p for _, p in sorted(zip(pdf["h"], pdf["html"]))]
    return pd.DataFrame({"host": [pdf["host"].iloc[0]], "template": [json.dumps(induce(pages), ensure_ascii=False)]})


class _Parsed(dict):
    """Templates in JSON to lists of (path, text)."""

    def __missing__(self, raw: str) -> list[tuple[str, str]]:
        if len(self) > 2000:
            self.clear()
        got = self[raw] = [tuple(x) for x in json.loads(raw)] if raw else []
        return got


def _find(batches):
    """Which of its host's proposed blocks each page holds, by their places in the proposal."""
    parsed = _Parsed()
    for batch in batches:
        found = []
        for page, t in zip(batch.column("html").to_pylist(), batch.column("template").to_pylist()):
            held = set(content(page))
            found.append([k for k, b in enumerate(parsed[t]) if b in held])
        yield pa.RecordBatch.from_arrays([batch.column("host"), batch.column("h"), pa.array(found, pa.list_(pa.int32()))], ["host", "h", "found"])


def _with_template(d: DataFrame, t: DataFrame, how: str) -> DataFrame:
    """d with the template of its host."""
    t = t.withColumnRenamed("host", "_h")
    if t.limit(BROADCAST_HOSTS + 1).count() <= BROADCAST_HOSTS:
        return d.join(F.broadcast(t), F.col("host") == F.col("_h"), how)
    d = d.withColumn("_salt", F.pmod(F.xxhash64("html"), F.lit(SALT)))
    t = t.withColumn("_s", F.explode(F.sequence(F.lit(0), F.lit(SALT - 1))))
    return d.join(t, (F.col("host") == F.col("_h")) & (F.col("_salt") == F.col("_s")), how)


def templates(pages: DataFrame, seed: int = 3) -> DataFrame:
    """host, template (JSON list of [path, text]): proposed by about SAMPLE different pages of each host, accepted by the share of all its different pages.

    The sample is chosen by hash, so no host is ranked in one task; equal pages count once.
    """
    scratch = Scratch(pages.sparkSession)
    p = with_host(pages.select("url", "html").where(F.length("html") > 0)).select("host", "html", F.xxhash64(F.lit(seed), "html").alias("h"))
    counts = scratch.save(p.select("host", "h").distinct().groupBy("host").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= LEAST_PAGES), "counts")
    known = counts.withColumnRenamed("host", "_h")
    share = F.lit(3.0 * SAMPLE) / F.col("n")
    if known.limit(BROADCAST_HOSTS * 20 + 1).count() <= BROADCAST_HOSTS * 20:
        known = F.broadcast(known)
    picked = p.join(known, F.col("host") == F.col("_h")).where(F.pmod(F.col("h"), F.lit(1 << 20)) / F.lit(float(1 << 20)) < share)
    picked = picked.groupBy("host", "h").agg(F.first("html").alias("html"))
    first = Window.partitionBy("host").orderBy("h")  # some dozen rows of each host
    picked = picked.withColumn("_r", F.row_number().over(first)).where(F.col("_r") <= SAMPLE).select("host", "h", "html")
    proposed = scratch.save(picked.groupBy("host").applyInPandas(_induce, "host string, template string").where("template <> '[]'"), "proposed")

    held = _with_template(p, proposed, "inner").select("host", "h", "html", "template").mapInArrow(_find, "host string, h long, found array<int>")
    held = held.groupBy("host", "h").agg(F.first("found").alias("found")).select("host", F.explode("found").alias("k"))
    held = held.groupBy("host", "k").agg(F.count(F.lit(1)).alias("m")).join(counts, "host").where(F.col("m") >= F.lit(AGREE) * F.col("n"))
    held = held.groupBy("host").agg(F.array_sort(F.collect_list("k")).alias("ks"))
    each = F.from_json("template", "array<array<string>>")
    accepted = held.join(proposed, "host").select("host", F.to_json(F.transform("ks", lambda k: each[k])).alias("template"))
    return scratch.save(accepted, "templates")


def _extract(batches):
    parsed, last, template = _Parsed(), None, frozenset()
    for batch in batches:
        texts = []
        for page, t in zip(batch.column("html").to_pylist(), batch.column("template").to_pylist()):
            if t != last:
                last, template = t, frozenset(parsed[t or ""])
            texts.append(extract(page or "", template))
        yield pa.RecordBatch.from_arrays([batch.column("page_id"), batch.column("url"), pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64())], ["page_id", "url", "text", "n_chars"])


def extract_pages(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars for every page."""
    d = _with_template(with_host(pages.select("page_id", "url", "html")), templates(pages), "left")
    id_type = pages.schema["page_id"].dataType.simpleString()
    return d.select("page_id", "url", "html", "template").mapInArrow(_extract, f"page_id {id_type}, url string, text string, n_chars long")
