"""Main text of web pages by wrapper induction.

The DOM trees of pages of one host are aligned by simple tree matching and merged into the
host's wrapper.  Its nodes are the block elements; runs of like siblings count as one repeated
node, so a wrapper is small however long the pages are.  A wrapper node whose text is the same
on every page is template; one whose text varies is a slot.  The content slot is the one that
holds the article: by its element, else the node that has nearly all text that varies and is
no link.  Every page is aligned with its host's wrapper; its text is what is aligned with the
content slot, without what is aligned with template and without the parts that elements, roles
or class names mark as navigation, adverts and the like.

Wrappers are merged inside each task first and then in rounds of FAN_IN, so a host with a third
of all pages sends one small row from each task and no task gets all of them.  A wrapper has
WRAPPER_NODES nodes at most: those that the fewest pages have go first, and what they would have
been aligned with counts as content.

Defined cases: a null or empty page has empty text; a page with no host, or the only one of its
host, or one that does not fit its host's wrapper, is aligned with a wrapper of its own, in
which nothing is template; where all pages of a host have the same content (copies), nothing of
it is template; elements nested deeper than MAX_DEPTH are laid side by side; repeated rows are
kept.
"""

from __future__ import annotations

import hashlib
import html
import json
import re
from collections.abc import Iterator

import pandas as pd
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keyset.shared import spread, stage

TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<[!?][^>]*+>|<(/?)([a-zA-Z][^\s/>]*+)((?:[^>\"']++|\"[^\"]*+\"|'[^']*+')*+)>", re.S)
ATTRIBUTE = re.compile(r"([^\s=/\"'>]+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?")
SPACE = re.compile(r"\s+")
DIGITS = re.compile(r"[0-9]+")
MAX_DEPTH = 200
#: Most children of a wrapper node, most nodes of a wrapper, wrappers that one task of a round merges.
KIDS, WRAPPER_NODES, FAN_IN = 64, 2_000, 64
#: Pages from which a constant text says something.
ENOUGH = 3
# Element classes of the public HTML standard (fixed values).
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript iframe xmp noembed noframes".split())
INLINE = frozenset("a abbr acronym b bdi bdo big br cite code data del dfn em font i img ins kbd label mark q rb rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split())
CLOSES_P = frozenset("address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr main menu nav ol p pre section summary table ul".split())
SIBLINGS = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}, "thead": {"tr", "td", "th"}, "tbody": {"tr", "td", "th", "thead", "tbody"}, "tfoot": {"tr", "td", "th", "tbody"}}
FENCE = {"li": {"ul", "ol", "menu"}, "dt": {"dl"}, "dd": {"dl"}, "tr": {"table"}, "td": {"table"}, "th": {"table"}, "option": {"select"}, "thead": {"table"}, "tbody": {"table"}, "tfoot": {"table"}}
NOT_TEXT = frozenset("script style noscript template iframe object embed svg canvas audio video map head title textarea select button input datalist nav footer aside form menu dialog xmp noembed noframes fieldset".split())
NOT_ROLE = frozenset("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar".split())
NOT_NAME = frozenset("ad ads adv advert advertisement adverts advertising banner banners breadcrumb breadcrumbs comment comments consent cookie cookies disqus footer gdpr header masthead menu modal nav navbar navigation newsletter notice notices notification overlay pager pagination popup popover promo promotion promoted recommended related replies reply responses search share sharing sidebar signup skip social sponsor sponsored subscribe subscription teaser toolbar widget widgets".split())
MAIN_NAME = ("article", "main")
HEADINGS = frozenset(("h1", "h2", "h3", "h4", "h5", "h6"))


class Node:
    """An element: label for alignment, children and texts in page order, mark if it cannot hold main text."""

    __slots__ = ("hidden", "items", "label", "main", "tag")

    def __init__(self, tag: str, attributes: str = ""):
        self.tag, self.items, self.hidden, self.main, self.label = tag, [], tag in NOT_TEXT, tag in MAIN_NAME, tag
        if attributes.strip(" /\t\r\n"):
            own = {m[1].lower(): html.unescape(m[2] or m[3] or m[4] or "") for m in ATTRIBUTE.finditer(attributes)}
            names = f"{own.get('class', '')} {own.get('id', '')}"
            words = set(re.findall(r"[a-z]+", re.sub(r"(?<=[a-z])(?=[A-Z])", " ", names).lower()))
            role = own.get("role", "").lower()
            self.main |= role == "main" or own.get("itemprop", "") == "articleBody"
            style = own.get("style", "").replace(" ", "").lower()
            self.hidden |= (tag not in ("html", "body", "main") and bool(words & NOT_NAME)) or role in NOT_ROLE or "hidden" in own or own.get("aria-hidden") == "true" or "display:none" in style
            if own.get("class"):
                self.label = f"{tag}.{'.'.join(sorted(set(DIGITS.sub('#', own['class']).split())))}"


def tree(page: str) -> Node:
    """The DOM tree, with the standard's implied ends of paragraphs, items and cells."""
    root = Node("")
    stack, at, flat = [root], 0, {}
    while (m := TOKEN.search(page, at)) is not None:
        if m.start() > at:
            stack[-1].items.append(page[at : m.start()])
        at = m.end()
        if m[2] is None:
            continue
        tag = m[2].lower()
        if m[1]:
            if flat.get(tag):  # the end of one that is too deep to be open
                flat[tag] -= 1
                continue
            for i in range(len(stack) - 1, 0, -1):
                if stack[i].tag == tag:
                    del stack[i:]
                    break
                if tag in INLINE and stack[i].tag not in INLINE:
                    break
            continue
        if tag in CLOSES_P:
            for i in range(len(stack) - 1, 0, -1):
                if stack[i].tag == "p":
                    del stack[i:]
                    break
                if stack[i].tag not in INLINE:
                    break
        if tag in SIBLINGS:
            cut = len(stack)
            for i in range(len(stack) - 1, 0, -1):
                if stack[i].tag in FENCE[tag]:
                    break
                if stack[i].tag in SIBLINGS[tag]:
                    cut = i
            del stack[cut:]
        node = Node(tag, m[3])
        stack[-1].items.append(node)
        if tag in RAW:
            end = re.compile(rf"</{tag}[\s/>]", re.I).search(page, at)
            stop = end.start() if end else len(page)
            if tag == "textarea" or tag == "title":
                node.items.append(page[at:stop])
            at = page.find(">", stop) + 1 if end and page.find(">", stop) >= 0 else len(page)
        elif tag not in VOID and not m[3].endswith("/"):
            if len(stack) < MAX_DEPTH:
                stack.append(node)
            else:
                flat[tag] = flat.get(tag, 0) + 1
    if at < len(page):
        stack[-1].items.append(page[at:])
    return root


def clean(text: str) -> str:
    return SPACE.sub(" ", html.unescape(text) if "&" in text else text).strip()


def blocks(node: Node, skip: frozenset[int] = frozenset()) -> list[str]:
    """Texts of the blocks below a node in page order."""
    out, held = [], []

    def flush() -> None:
        if held and (text := clean("".join(held))):
            out.append(text)
        held.clear()

    todo: list = [iter(node.items)]
    ends: list[bool] = [True]
    in_header: list[bool] = [False]
    while todo:
        x = next(todo[-1], None)
        if x is None:
            todo.pop()
            in_header.pop()
            if ends.pop():
                flush()
        elif isinstance(x, str):
            if not in_header[-1]:
                held.append(x)
        elif x.tag in ("br", "wbr"):
            held.append(" " if x.tag == "br" else "")
        elif (x.hidden and x.tag != "header") or id(x) in skip:
            if x.tag not in INLINE and x.tag not in ("script", "style", "template", "noscript"):
                flush()
        else:
            block = x.tag not in INLINE
            if block:
                flush()
            todo.append(iter(x.items))
            ends.append(block)
            in_header.append((in_header[-1] or x.tag == "header") and x.tag not in HEADINGS)
    return out


# A wrapper node is [label, pages, text code or None if it varies, characters, characters in links,
# children]; a page's own shape has the elements that it stands for as a seventh part.
LABEL, PAGES, CODE, CHARS, LINKS, CHILDREN, ELEMENTS = range(7)
NO_SHAPE = NOT_TEXT - {"nav", "footer", "aside", "form"} | VOID


def code_of(text: str) -> str:
    return hashlib.blake2b(text.encode("utf-8", "surrogatepass"), digest_size=6).hexdigest()


def shape(nodes: list[Node]) -> list:
    """The wrapper of one page's like siblings: what is inline belongs to their text."""
    own: list[str] = []
    kids: list[list[Node]] = []
    links = 0

    def gather(node: Node, linked: bool) -> None:
        nonlocal links
        for x in node.items:
            if isinstance(x, str):
                own.append(x)
                links += len(x) if linked else 0
            elif x.tag in INLINE:
                gather(x, linked or x.tag == "a")
            elif x.tag not in NO_SHAPE:
                if kids and kids[-1][0].label == x.label:
                    kids[-1].append(x)
                else:
                    kids.append([x])

    for node in nodes:
        gather(node, False)
        own.append("\n")
    if len(kids) > KIDS:  # by label, wherever they are, and then the largest
        by_label: dict[str, list[Node]] = {}
        for run in kids:
            by_label.setdefault(run[0].label, []).extend(run)
        kids = list(by_label.values())
    text = clean("".join(own))
    return [nodes[0].label, 1, code_of(text), len(text), min(links, len(text)), few([shape(run) for run in kids]), nodes]


def few(kids: list[list]) -> list[list]:
    """The KIDS children that most pages have, in their order."""
    if len(kids) <= KIDS:
        return kids
    best = sorted(range(len(kids)), key=lambda i: (-kids[i][PAGES], -kids[i][CHARS], i))[:KIDS]
    return [kids[i] for i in sorted(best)]


def matching(a: list, b: list, memo: dict) -> tuple[int, list[tuple[int, int]]]:
    """Simple tree matching: size of the largest order-keeping match of two trees, and the pairs of children in it."""
    if a[LABEL] != b[LABEL]:
        return 0, []
    if (key := (id(a), id(b))) in memo:
        return memo[key]
    p, q = a[CHILDREN], b[CHILDREN]
    if [x[LABEL] for x in p] == [x[LABEL] for x in q]:
        got = 1 + sum(matching(x, y, memo)[0] for x, y in zip(p, q, strict=True)), [(i, i) for i in range(len(p))]
    else:
        best = [[0] * (len(q) + 1) for _ in range(len(p) + 1)]
        for i, x in enumerate(p):
            for j, y in enumerate(q):
                best[i + 1][j + 1] = max(best[i][j + 1], best[i + 1][j], best[i][j] + matching(x, y, memo)[0])
        pairs, i, j = [], len(p), len(q)
        while i and j:
            if best[i][j] == best[i - 1][j]:
                i -= 1
            elif best[i][j] == best[i][j - 1]:
                j -= 1
            else:
                i, j = i - 1, j - 1
                pairs.append((i, j))
        got = 1 + best[-1][-1], pairs[::-1]
    memo[key] = got
    return got


def merge(a: list, b: list, memo: dict | None = None) -> list:
    """The wrapper of both; the nodes of either are kept, aligned ones become one."""
    memo = {} if memo is None else memo
    _, pairs = matching(a, b, memo)
    p, q, kids, i, j = a[CHILDREN], b[CHILDREN], [], 0, 0
    for x, y in [*pairs, (len(p), len(q))]:
        kids += p[i:x] + q[j:y]
        if x < len(p):
            kids.append(merge(p[x], q[y], memo))
        i, j = x + 1, y + 1
    return [a[LABEL], a[PAGES] + b[PAGES], a[CODE] if a[CODE] == b[CODE] else None, a[CHARS] + b[CHARS], a[LINKS] + b[LINKS], few(kids)]


def bounded(w: list) -> list:
    """The wrapper without its rarest nodes, as far as WRAPPER_NODES asks for it."""

    def cut(node: list, least: int) -> list:
        return [*node[:CHILDREN], [cut(x, least) for x in node[CHILDREN] if x[PAGES] >= least]]

    def size(node: list) -> int:
        return 1 + sum(map(size, node[CHILDREN]))

    least = 1
    while size(w) > WRAPPER_NODES and least <= w[PAGES]:
        least *= 2
        w = cut(w, least)
    return w if size(w) <= WRAPPER_NODES else [*w[:CHILDREN], []]


def plain(w: list) -> list:
    """A shape without its elements."""
    return [*w[:CHILDREN], [plain(x) for x in w[CHILDREN]]]


def varying(w: list) -> int:
    """Characters outside links in slots below a wrapper node."""
    return (w[CHARS] - w[LINKS] if w[CODE] is None or w[PAGES] < ENOUGH else 0) + sum(map(varying, w[CHILDREN]))


def is_template(w: list) -> bool:
    """The same text on enough pages, here and below."""
    return w[PAGES] >= ENOUGH and w[CODE] is not None and all(map(is_template, w[CHILDREN]))


def is_hidden(label: str) -> bool:
    """By its label alone: element or class names that hold no main text."""
    tag, _, names = label.partition(".")
    return tag in NOT_TEXT or tag not in ("html", "body", "main", *MAIN_NAME) and bool(set(re.findall(r"[a-z]+", re.sub(r"(?<=[a-z])(?=[A-Z])", " ", names).lower())) & NOT_NAME)


def content_slot(w: list) -> list[list]:
    """The wrapper nodes from the root to the content slot."""

    def find(path: list[list], tag: str) -> list[list] | None:
        for x in path[-1][CHILDREN]:
            if not is_hidden(x[LABEL]):
                if x[LABEL].partition(".")[0] == tag and 2 * x[PAGES] >= w[PAGES]:
                    return [*path, x]
                if got := find([*path, x], tag):
                    return got
        return None

    for tag in MAIN_NAME:
        if got := find([w], tag):
            return got
    path = [w]
    while inner := [x for x in path[-1][CHILDREN] if not is_hidden(x[LABEL])]:  # down to the node that holds nearly all text that varies
        best = max(inner, key=varying)
        if not varying(best) or varying(best) < 0.9 * max(1, varying(path[-1])):
            break
        path.append(best)
    return path


def aligned(page: list, wrapper: list, path: list[list]) -> tuple[list[Node], frozenset[int]] | None:
    """The page's elements in the content slot, and the ids of those that are template; None if the page has no such slot."""
    memo: dict = {}
    own, other = page, wrapper
    for node in path[1:]:
        pairs = matching(own, other, memo)[1]
        place = next(k for k, x in enumerate(other[CHILDREN]) if x is node)
        at = next((i for i, j in pairs if j == place), None)
        if at is None:
            return None
        own, other = own[CHILDREN][at], node
    skip: set[int] = set()
    if varying(other):
        todo = [(own, other)]
        while todo:
            x, y = todo.pop()
            for i, j in matching(x, y, memo)[1]:
                if is_template(y[CHILDREN][j]):
                    skip.update(map(id, x[CHILDREN][i][ELEMENTS]))
                else:
                    todo.append((x[CHILDREN][i], y[CHILDREN][j]))
    return own[ELEMENTS], frozenset(skip)


def extract(page: str, wrapper: list | None) -> str:
    """Blocks of the main text, joined by line ends."""
    if not page:
        return ""
    root = tree(page)
    mains: list[Node] = []

    def find(node: Node) -> None:  # roles and the like name a main part too
        for x in node.items:
            if isinstance(x, Node) and not x.hidden:
                mains.append(x) if x.main and x.tag not in MAIN_NAME else find(x)

    own = shape([root])
    got = aligned(own, wrapper, content_slot(wrapper)) if wrapper is not None else None
    if got is None:
        slot = content_slot(own)
        if slot[-1][LABEL].partition(".")[0] not in MAIN_NAME:
            find(root)
        got = (mains, frozenset()) if mains else aligned(own, own, slot)
    nodes, skip = got
    return "\n".join(b for x in nodes if not x.hidden for b in blocks(x, skip))


def hosted(pages: DataFrame, id_col: str, url_col: str, html_col: str) -> DataFrame:
    url = F.col(url_col).cast("string")
    host = F.lower(F.regexp_extract(F.coalesce(url, F.lit("")), r"^[a-zA-Z][a-zA-Z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]*)", 1))
    return pages.select(F.col(id_col).cast("long").alias("page_id"), url.alias("url"), F.coalesce(F.col(html_col).cast("string"), F.lit("")).alias("html"), host.alias("host"))


def induce(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """(host, wrapper): the wrapper of every host, as JSON."""

    def partial(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: dict[str, list] = {}
        part = TaskContext.get().partitionId()

        def rows() -> pd.DataFrame:
            return pd.DataFrame({"host": list(held), "part": part, "wrapper": [json.dumps(w) for w in held.values()]}).astype({"host": object, "part": "int64", "wrapper": object})

        for f in frames:
            for host, page in zip(f["host"], f["html"], strict=True):
                own = plain(shape([tree(page)]))
                held[host] = bounded(merge(held[host], own)) if host in held else bounded(own)
                if len(held) >= 20_000:
                    yield rows()
                    held.clear()
        yield rows()

    def together(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            out = []
            for parts in f["parts"]:
                whole = None
                for p in sorted(parts):
                    own = json.loads(p)
                    whole = own if whole is None else bounded(merge(whole, own))
                out.append(json.dumps(whole))
            yield pd.DataFrame({"host": f["host"], "part": f["part"], "wrapper": out})

    base = spread(hosted(pages, id_col, url_col, html_col).where("host <> ''").select("host", "html"))
    schema, n = "host string, part long, wrapper string", base.rdd.getNumPartitions()
    parts = base.mapInPandas(partial, schema)
    while True:
        n = -(-n // FAN_IN)
        parts = parts.withColumn("part", F.floor(F.col("part") / FAN_IN)).groupBy("host", "part").agg(F.collect_list("wrapper").alias("parts")).mapInPandas(together, schema)
        if n <= 1:
            return parts.select("host", "wrapper")


def main_text(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """page_id, url, text, n_chars of every page."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        wrappers: dict[str, list] = {}
        for f in frames:
            if len(wrappers) > 5_000:
                wrappers.clear()
            texts = []
            for host, page, w in zip(f["host"], f["html"], f["wrapper"], strict=True):
                if w and host not in wrappers:
                    wrappers[host] = json.loads(w)
                texts.append(extract(page, wrappers.get(host)))
            yield pd.DataFrame({"page_id": f["page_id"].astype("Int64"), "url": f["url"], "text": texts, "n_chars": [len(t) for t in texts]})

    base = hosted(pages, id_col, url_col, html_col)
    return base.join(stage(induce(pages, id_col, url_col, html_col), "wrappers"), "host", "left").mapInPandas(run, "page_id long, url string, text string, n_chars long")
