"""Main text of web pages by consensus of a host's pages.

Each page is parsed to a tree and its containers are scored by the text of their paragraphs. The best container's
generalised path (tags with their classes, digits blotted out) is the page's vote; Spark counts the votes of each
host. Every page is then read again: the containers on its host's winning path give the text, all of them in page
order, unless the page has none, or they have less than LEAST_SHARE of the score of its own best container. A
container inside an article or main element stands for the whole of the outermost one.

Menus, headers, footers, sidebars, notices, adverts, forms, scripts, styles and reader comments are known by tag,
role or words of class and id; a container that holds an article or main element is never one of them. Inside an
article more is asked for: a class or id that is such a word as a whole, or a word of it along with text that is
mostly links. Text is cut at block elements; references are decoded, white space becomes one space, blocks are joined in page order.

A null or empty page gives an empty text. A page with a null url, or without a host in it, goes by the path of its
own best container. Equal votes go to the higher sum of scores, then to the smaller path. Malformed markup is read leniently.
Rows that repeat vote each; columns beyond page_id, url and html are ignored.
"""

from __future__ import annotations

import html as references
import re
from bisect import bisect_right

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, portions, ship

#: Hosts up to this number have their winning paths broadcast; more are joined by a shuffle.
BROADCAST_HOSTS = 50_000
LEAST_SHARE = 0.3

# Element names of HTML, and words that name parts around an article.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title xmp iframe noembed noframes".split())
INLINE = frozenset("a abbr b bdi bdo big cite code data del dfn em font i ins kbd mark q ruby rt rp s samp small span strike strong sub sup time tt u var wbr".split())
DROPPED = frozenset("head script style noscript template svg math iframe object canvas nav footer aside form button select input textarea label dialog menu title xmp noembed noframes audio video map".split())
CONTAINERS = frozenset("article main section div td body html".split())
AROUND = frozenset(
    "nav navbar navigation menu menubar breadcrumb breadcrumbs header masthead footer sidebar aside ad ads adv advert adverts advertisement advertising banner promo promotion promoted sponsor sponsored cookie cookies consent gdpr notice notices notification alert popup modal overlay comment comments commentlist disqus discussion respond reply replies social share sharing related recommended newsletter subscribe subscription signup login search toolbar widget pagination pager skip copyright legal disclaimer".split()
)
#: Of these, the ones that name an article's own parts as often; inside an article they say nothing alone.
OWN_PARTS = frozenset("header masthead banner discussion".split())
#: Words that mark a header as an article's own.
ARTICLE_WORDS = frozenset("post entry article story content main".split())
MOST_LINKED = 0.5
ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar".split())
CLOSES = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}, "tbody": {"tr", "td", "th", "thead", "tbody"}}
P_LIMITS = {"td", "th", "button", "object", "table"}
LIMITS = {"li": {"ul", "ol"}, "dt": {"dl"}, "dd": {"dl"}, "tr": {"table"}, "td": {"table", "tr"}, "th": {"table", "tr"}, "option": {"select"}, "tbody": {"table"}}

TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([A-Za-z][^\s/>]*)((?:[^>\"']+|\"[^\"]*\"|'[^']*')*+)>|<(/?)([A-Za-z][^\s/>]*)([^>]*)>", re.S)
ATTRIBUTE = re.compile(r"""([^\s=/"'<>]+)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""")


class Node:
    __slots__ = ("tag", "words", "named", "hidden", "items", "parent", "core", "classes", "text", "linked")

    def __init__(self, tag: str, attributes: str, parent: Node | None):
        self.tag, self.parent, self.items, self.core = tag, parent, [], tag in ("article", "main")
        self.text = self.linked = 0
        found = {k.lower(): a or b or c for k, a, b, c in ATTRIBUTE.findall(attributes)} if attributes else {}
        self.classes = sorted({re.sub(r"\d+", "#", c) for c in references.unescape(found.get("class", "")).lower().split()})
        names = f"{found.get('class', '')} {found.get('id', '')}".lower().split() if found else ()
        #: Words of class and id, and classes and ids as a whole, that name parts around an article.
        self.words = {w for x in names for w in re.split(r"[^a-z]+", x) if w in AROUND}
        self.named = {x for x in names if x in AROUND and x not in OWN_PARTS} if self.words else set()
        if "header" in self.words and any(ARTICLE_WORDS & set(re.split(r"[^a-z]+", x)) for x in names if "header" in x):
            self.words.discard("header")
        hidden = "display:none" in found.get("style", "").replace(" ", "").lower() or "hidden" in attributes.lower().split()
        self.hidden = found.get("role", "").lower() in ROLES or hidden or found.get("aria-hidden") == "true"


class Open:
    """The open elements, outermost first, with the places of each tag among them: no step climbs the tree."""

    def __init__(self, root: Node):
        self.nodes = [root]
        self.at: dict[str, list[int]] = {root.tag: [0]}
        self.blocks = [0]

    def push(self, node: Node) -> None:
        self.at.setdefault(node.tag, []).append(len(self.nodes))
        if node.tag not in INLINE:
            self.blocks.append(len(self.nodes))
        self.nodes.append(node)

    def leave_from(self, place: int) -> None:
        """Close the elements from this place on."""
        while len(self.nodes) > place:
            node = self.nodes.pop()
            self.at[node.tag].pop()
            if node.tag not in INLINE:
                self.blocks.pop()

    def close(self, name: str) -> None:
        """An end tag: it closes the innermost such element, unless that is an inline one around an open block, or none."""
        places = self.at.get(name)
        if places and places[-1] > 0 and not (name in INLINE and self.blocks[-1] > places[-1]):
            self.leave_from(places[-1])

    def leave(self, ends: set[str], limits: set[str]) -> None:
        """Close the outermost element of `ends` that is open within the innermost of `limits`."""
        scope = max((self.at[t][-1] for t in limits if self.at.get(t)), default=0)
        first = [p[i] for t in ends if (p := self.at.get(t)) and (i := bisect_right(p, scope)) < len(p)]
        if first:
            self.leave_from(min(first))


def parse(page: str) -> Node:
    root = Node("html", "", None)
    opened = Open(root)
    at, size = 0, len(page)
    low, has_body, has_words, has_article = None, False, False, False
    while at < size:
        m = TOKEN.search(page, at)
        end = m.start() if m else size
        if end > at:
            opened.nodes[-1].items.append(page[at:end])
        if not m:
            break
        at = m.end()
        name = m[2] or m[5]
        if name is None:
            if page.startswith("<![CDATA[", m.start()):
                opened.nodes[-1].items.append(references.escape(page[m.start() + 9 : at - 3]))
            continue
        name, closing, attributes = name.lower(), m[1] or m[4], m[3] or m[6] or ""
        if closing:
            opened.close(name)
            continue
        if name == "html" or (name == "body" and has_body):
            continue
        has_body = has_body or name == "body"
        if name in CLOSES:
            opened.leave(CLOSES[name], LIMITS[name])
        elif name not in INLINE and name not in VOID:
            opened.leave({"p"}, P_LIMITS)
        node = opened.nodes[-1]
        child = Node(name, attributes, node)
        node.items.append(child)
        has_words, has_article = has_words or bool(child.words), has_article or name == "article"
        if child.core:
            up = node
            while up is not None and not up.core:
                up.core, up = True, up.parent
        if name in RAW and not attributes.endswith("/"):
            low = page.lower() if low is None else low
            stop = low.find(f"</{name}", at) if len(low) == size else page.find(f"</{name}", at)
            stop = size if stop < 0 else stop
            child.items.append(page[at:stop])
            at = page.find(">", stop) + 1 or size
        elif name not in VOID and not (attributes.endswith("/") and name in ("svg", "path")):
            opened.push(child)
    if has_words and has_article:
        count_text(root)
    return root


def count_text(root: Node) -> None:
    """Set the length of each element's text, and of the part of it that is in links."""
    stack = [(root, iter(root.items), root.tag == "a")]
    while stack:
        n, items, link = stack[-1]
        x = next(items, None)
        if x is None:
            stack.pop()
            if stack:
                up = stack[-1][0]
                up.text += n.text
                up.linked += n.linked
        elif isinstance(x, str):
            size = len(x.strip())
            n.text += size
            n.linked += size * link
        else:
            stack.append((x, iter(x.items), link or x.tag == "a"))


def unwanted(n: Node, in_article: bool) -> bool:
    if n.tag in DROPPED:
        return True
    if n.core or n.tag in ("body", "html"):
        return False
    if n.hidden or not in_article:
        return n.hidden or bool(n.words) or n.tag == "header"
    return bool(n.named) or (bool(n.words) and n.linked >= MOST_LINKED * n.text)


def blocks(root: Node) -> list[str]:
    """The texts of root's blocks in page order, without what stands around an article."""
    out: list[str] = []
    run: list[str] = []

    def flush() -> None:
        if run:
            text = " ".join(references.unescape("".join(run)).split())
            if text:
                out.append(text)
            run.clear()

    stack: list = [(iter(root.items), root.tag not in INLINE, root.tag == "article")]
    while stack:
        items, is_block, in_article = stack[-1]
        x = next(items, None)
        if x is None:
            stack.pop()
            if is_block:
                flush()
        elif isinstance(x, str):
            run.append(x)
        elif x.tag in ("br", "hr", "wbr"):
            run.append("" if x.tag == "wbr" else " ")
        elif not unwanted(x, in_article):
            is_block = x.tag not in INLINE
            if is_block:
                flush()
            stack.append((iter(x.items), is_block, in_article or x.tag == "article"))
    flush()
    return out


class Container:
    """A container: its node, the container it is in, its step of the path, and its score."""

    __slots__ = ("node", "up", "step", "matched", "score")

    def __init__(self, node: Node, up: Container | None, path: str | None):
        self.node, self.up, self.score = node, up, 0.0
        self.step = f"/{node.tag}{''.join('.' + c for c in node.classes)}"
        # how much of the given path this container's path is, if it is a beginning of it
        before = 0 if up is None else up.matched
        self.matched = before + len(self.step) if path is not None and before is not None and path.startswith(self.step, before) else None

    def path(self) -> str:
        steps, c = [], self
        while c is not None:
            steps.append(c.step)
            c = c.up
        return "".join(reversed(steps))


def containers(root: Node, path: str | None = None) -> list[Container]:
    """The containers in page order, scored: the text of their own blocks without links, and half their children's."""
    out: list[Container] = []

    def enter(n: Node, up: Container | None, in_article: bool) -> list:
        """Node, its items, itself or the container it is in, in an article, text outside of containers, scores below."""
        if n.tag in CONTAINERS:
            up = Container(n, up, path)
            out.append(up)
        return [n, iter(n.items), up, in_article, 0.0, 0.0]

    stack = [enter(root, None, False)]
    while stack:
        frame = stack[-1]
        n, items, up, in_article, own, below = frame
        x = next(items, None)
        if isinstance(x, str):
            frame[4] += len(x.strip()) * (0.0 if n.tag == "a" else 1.0)
        elif x is not None:
            if not unwanted(x, in_article):
                stack.append(enter(x, up, in_article or x.tag == "article"))
        else:
            stack.pop()
            if n.tag in CONTAINERS:
                below = own + below / 2
                up.score = below * (1.5 if n.tag in ("article", "main") else 1.0)
                own = 0.0
            if stack:
                stack[-1][5] += below
                stack[-1][4] += 0.0 if stack[-1][0].tag == "a" else own
    return out


def best(page: str | None) -> tuple[str, float] | None:
    """Path and score of a page's best container; None if it has no text."""
    if not page:
        return None
    own = max(containers(parse(page)), key=lambda c: c.score)
    return (own.path(), own.score) if own.score > 0 else None


def on_path(found: list[Container], path: str | None) -> list[Container]:
    """The containers on the path that containers() was given."""
    return [c for c in found if path is not None and c.matched == len(path)]


def whole(chosen: list[Container]) -> list[Node]:
    """The outermost article or main element around each chosen container, or its own node, once each."""
    nodes: dict[int, Node] = {}
    for c in chosen:
        top = c.node
        while c is not None:
            top = c.node if c.node.tag in ("article", "main") else top
            c = c.up
        nodes[id(top)] = top
    return list(nodes.values())


def extract(page: str | None, path: str | None) -> str:
    """A page's text by its host's path, or by the path of its own best container."""
    if not page:
        return ""
    root = parse(page)
    found = containers(root, path)
    own = max(found, key=lambda c: c.score)
    chosen = on_path(found, path)
    score = sum(c.score for c in chosen)
    if not (score > 0 and score >= LEAST_SHARE * own.score):
        path = own.path()
        chosen = on_path(containers(root, path), path)
    return " ".join(b for n in whole(chosen) for b in blocks(n))


def host_of(url):
    return F.regexp_extract(F.lower(F.coalesce(url, F.lit(""))), r"^[a-z][a-z0-9+.\-]*://(?:[^/?#@]*@)?([^/:?#\s]+)", 1)


def host_paths(pages: DataFrame) -> DataFrame:
    """The winning path of each host (host, path, votes) of pages (url, html)."""
    ship(pages.sparkSession)

    def vote(batches):
        for b in portions(batches, 1 << 21, "html"):
            votes = [best(x) for x in b.column("html").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("host"), pa.array([v and v[0] for v in votes], pa.string()), pa.array([v and v[1] for v in votes], pa.float64())], ["host", "path", "score"])

    votes = pages.select(host_of(F.col("url")).alias("host"), "html").where("host <> ''").mapInArrow(vote, "host string, path string, score double")
    count = votes.where("path is not null").groupBy("host", "path").agg(F.count(F.lit(1)).alias("votes"), F.sum(F.col("score").cast("decimal(30,1)")).alias("score"))
    least = F.struct(-F.col("votes"), -F.col("score"), "path")
    return count.groupBy("host").agg(F.min(least).alias("w")).select("host", "w.path", (-F.col("w.col1")).alias("votes"))


def main_text(pages: DataFrame) -> DataFrame:
    """page_id, url, text and n_chars of each row of pages (page_id, url, html)."""
    winners = cut(host_paths(pages)).select("host", "path")
    if winners.limit(BROADCAST_HOSTS + 1).count() <= BROADCAST_HOSTS:
        winners = F.broadcast(winners)

    def read(batches):
        for b in portions(batches, 1 << 21, "html"):
            texts = [extract(x, p) for x, p in zip(b.column("html").to_pylist(), b.column("path").to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([b.column("page_id"), b.column("url"), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], ["page_id", "url", "text", "n_chars"])

    rows = pages.select("page_id", "url", "html", host_of(F.col("url")).alias("host")).join(winners, "host", "left").select("page_id", "url", "html", "path")
    return rows.mapInArrow(read, f"page_id {pages.schema['page_id'].dataType.simpleString()}, url string, text string, n_chars long")
