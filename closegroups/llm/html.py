"""HTML extraction by consensus host paths.

Pass one scores the containers of every page by the text in and, less, below them, widens the best to the whole article
(what lies beside it may be its headline or other parts), and lets the page vote for the
generalised path (tags with their classes, numbers in them dropped) of that container.  Votes are
summed per host in Spark; the paths that win enough of a host's votes are its consensus.  Pass two extracts from the first
container of the page on a winning path, or from the page's own best container if
it has none of them.

Null or empty html, or html without text: the empty string.  Unclosed tags, stray end tags
and cut references are read as browsers read them.  Very long pages are read whole.  Repeated rows
each keep a row.  Pages without a host vote together under the empty host.
Ties between paths: more text, then the smaller path; between containers of a page: the first.
A quote that a tag never closes does not hide what follows: that tag ends at the next `>`.  All steps take time in proportion to the
page, however deep or broken it is.
"""

from __future__ import annotations

import html as references
import re
from collections.abc import Iterator
from typing import NamedTuple

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from closegroups.llm.common import saved
from closegroups.llm.urlfilter import host_of

SENT_HOSTS = 100_000  # hosts whose winning paths, a few hundred bytes each, are sent to every task
SALTS = 64

VOTES = "host string, path string, weight double"
TEXTS = "page_id long, url string, text string, n_chars long"

# Fixed values of HTML: elements without content, with raw content, and that begin a block.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript iframe xmp noembed noframes head".split())
SKIPPED = frozenset("template svg math select button object canvas audio video".split())  # passed over where they are closed; else their tag alone
BLOCKS = frozenset("address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol option p pre section summary table tbody td tfoot th thead tr ul caption".split())
CLOSES = {  # an opening tag ends these, if open within the nearest of BOUNDS
    "li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"},
    "tbody": {"tr", "td", "th", "thead", "tbody"}, "option": {"option"},
}
BOUNDS = {"li": {"ul", "ol", "menu"}, "dt": {"dl"}, "dd": {"dl"}, "tr": {"table"}, "td": {"table"}, "th": {"table"}, "tbody": {"table"}, "option": {"select"}}
ENDS_P = BLOCKS - {"td", "th", "tr", "tbody", "thead", "tfoot", "caption", "body", "html", "option", "legend"}
# What is not the article: by tag, and by words in class, id or role.
SIDE_TAGS = frozenset("nav aside footer form menu dialog fieldset".split())
SIDE_WORDS = frozenset(
    "ad ads adv advert adverts advertisement advertising adsense sponsor sponsored promo promoted promotion nav navbar navigation menu menubar breadcrumb breadcrumbs"
    " sidebar side aside rail footer foot header masthead topbar toolbar banner notice notices cookie cookies consent gdpr popup modal overlay newsletter subscribe subscription"
    " signup login share sharing social related recommended recommendations comment comments commentlist respond reply replies disqus pagination pager tags widget widgets skip hidden search complementary contentinfo".split()
)
BODY_WORDS = frozenset("article content post entry story main body text maincontent articlebody postbody".split())

TAG = re.compile(r"""<(/?)([a-zA-Z][^\s/>]*+)((?:[^>"']++|"[^"]*+"|'[^']*+')*+)>""")
NAME = re.compile(r"</?([a-zA-Z][^\s/>]*+)")
COMMENT_END = re.compile(r"--!?>")
MARK = re.compile(r"""[>"']""")
ATTR = re.compile(r"""(?<![^\s"'/])(class|id|role|hidden|aria-hidden|style)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+)))?""", re.I)
SPACE = re.compile(r"\s+")
CONTAINERS = frozenset("#root html body main article section div td blockquote".split())
DECAY = 0.75  # of a nested container's score that counts for the one around it
SIBLING = 0.2  # of the best container's text that makes one beside it a part of the same article


# For each tag, the scopes it ends or bounds; the last open node of a scope says whether there is one to end.
SCOPES = {"p": ({"p"}, {"td", "th", "table", "button"})} | {tag: (CLOSES[tag], BOUNDS[tag]) for tag in CLOSES}
SCOPES_OF = {tag: [key for key, (names, bounds) in SCOPES.items() if tag in names | bounds] for tag in set().union(*(n | b for n, b in SCOPES.values()))}


class Node:
    __slots__ = ("tag", "words", "parent", "kids", "depth")

    def __init__(self, tag: str, words: frozenset, parent: Node | None):
        self.tag, self.words, self.parent, self.kids, self.depth = tag, words, parent, [], 0  # kids: nodes and strings; depth: of open nodes

    @property
    def step(self) -> str:
        return ".".join([self.tag, *sorted({re.sub(r"\d+", "", w) for w in self.words} - {""})])

    @property
    def path(self) -> str:
        steps, x = [], self
        while x is not None:
            steps.append(x.step)
            x = x.parent
        return ">".join(reversed(steps))


class Token(NamedTuple):
    start: int
    end: int
    tag: str  # empty: a comment or declaration
    closing: bool
    attrs: str


def raw_end(tag: str, html: str, at: int, unclosed: set[str]) -> int:
    """Where the raw content that begins at a position ends; all to the end of the page if nothing closes it, but for a head."""
    end = None if tag in unclosed else re.compile(rf"</{tag}\s*+>", re.I).search(html, at)
    if end is None:
        unclosed.add(tag)
        return at if tag == "head" else len(html)
    return end.end()


def tokens(html: str) -> Iterator[Token]:
    """Tags, comments and declarations in page order; those of raw elements reach over their content.

    Each scan that finds no end is remembered by the quotes it passed, and not walked again.
    """
    at, next_gt, none_from = 0, -1, len(html)
    absent: dict[str, int] = {}  # from where on there is no more quote of a kind
    failed: set[int] = set()  # opening quotes from which no tag's end is reached
    unclosed: set[str] = set()
    broken = False

    def end_of(start: int) -> int | None:
        """Position of the `>` outside of quotes that is reached from outside of quotes."""
        nonlocal none_from
        i, passed = start, []
        while i < none_from:
            m = MARK.search(html, i)
            if m is None:
                none_from = i
                break
            if m[0] == ">":
                return m.start()
            q = m.start()
            if q in failed:
                break
            passed.append(q)
            close = html.find(m[0], q + 1) if q < absent.get(m[0], q + 1) else -1
            if close < 0:
                absent[m[0]] = min(q, absent.get(m[0], q))
                break
            i = close + 1
        failed.update(passed)
        return None

    while (lt := html.find("<", at)) >= 0:
        if html.startswith("<!--", lt):
            end = COMMENT_END.search(html, lt + 4)
            at = end.end() if end else len(html)
            yield Token(lt, at, "", False, "")
            continue
        if next_gt < lt:
            next_gt = html.find(">", lt)
            if next_gt < 0:  # nothing more but a comment that is not closed
                at = html.find("<!--", lt)
                if at >= 0:
                    yield Token(at, len(html), "", False, "")
                return
        m = None if broken else TAG.match(html, lt)
        if m:
            end, tag, closing, attrs = m.end(), m[2].lower(), bool(m[1]), m[3]
        elif name := NAME.match(html, lt):
            broken = True
            gt = end_of(name.end())
            end, tag, closing = (next_gt if gt is None else gt) + 1, name[1].lower(), html[lt + 1] == "/"
            attrs = html[name.end() : end - 1]
        elif html[lt + 1 : lt + 2] in ("!", "?", "/"):
            at = next_gt + 1
            yield Token(lt, at, "", False, "")
            continue
        else:
            at = lt + 1
            continue
        at = raw_end(tag, html, end, unclosed) if tag in RAW and not closing else end
        yield Token(lt, at, tag, closing, attrs)


def paired(found: list[Token]) -> dict[int, int]:
    """For each SKIPPED element that is closed: the place of its end tag among the tokens, by that of its opening tag."""
    ends: dict[int, int] = {}
    opened: dict[str, list[int]] = {}
    for i, t in enumerate(found):
        if t.tag in SKIPPED:
            if not t.closing:
                if not (t.attrs.endswith("/") and t.tag in ("svg", "math", "canvas")):
                    opened.setdefault(t.tag, []).append(i)
            elif opened.get(t.tag):
                ends[opened[t.tag].pop()] = i
    return ends


def parse(html: str) -> Node:
    root = Node("#root", frozenset(), None)
    nodes, counts, scopes = [root], {}, {key: [] for key in SCOPES}  # open nodes; how many by tag; those that matter to each scope

    def close(node: Node) -> None:
        while len(nodes) > node.depth:
            x = nodes.pop()
            counts[x.tag] -= 1
            for key in SCOPES_OF.get(x.tag, ()):
                scopes[key].pop()

    def unwind(key: str) -> None:
        if scopes[key] and scopes[key][-1].tag not in SCOPES[key][1]:
            close(scopes[key][-1])

    found = list(tokens(html))
    skips = paired(found)
    at = i = 0
    while i < len(found):
        start, end, tag, closing, attributes = found[i]
        if start > at:
            nodes[-1].kids.append(html[at:start])
        if not closing and i in skips:
            i = skips[i]
            end = found[i].end
        at, i = end, i + 1
        if not tag or tag in SKIPPED and not closing or tag in RAW and not closing:
            continue
        if closing:
            if counts.get(tag):
                while nodes[-1].tag != tag:
                    close(nodes[-1])
                close(nodes[-1])
            elif tag == "br":
                nodes[-1].kids.append(" ")
            continue
        if tag == "br":
            nodes[-1].kids.append(" ")
            continue
        words: frozenset = frozenset()
        if attributes:
            attrs = {a[0].lower(): a[1] or a[2] or a[3] for a in ATTR.findall(attributes)}
            if attrs:
                words = frozenset(re.findall(r"[a-z0-9]+", re.sub(r"(?<=[a-z])(?=[A-Z])", "-", f"{attrs.get('class', '')} {attrs.get('id', '')} {attrs.get('role', '')}").lower()))
                if "hidden" in attrs or attrs.get("aria-hidden") == "true" or re.search(r"display\s*:\s*none", attrs.get("style", "")):
                    words |= {"hidden"}
        if tag in ENDS_P:
            unwind("p")
        if tag in CLOSES:
            unwind(tag)
        node = Node(tag, words, nodes[-1])
        nodes[-1].kids.append(node)
        if tag not in VOID and not (attributes.endswith("/") and tag not in BLOCKS):
            node.depth = len(nodes)
            nodes.append(node)
            counts[tag] = counts.get(tag, 0) + 1
            for key in SCOPES_OF.get(tag, ()):
                scopes[key].append(node)
    if at < len(html):
        nodes[-1].kids.append(html[at:])
    return root


def is_side(node: Node, inside: bool) -> bool:
    """Whether a container is none of the article; a header within the article may hold its title."""
    if node.tag in SIDE_TAGS or (node.tag == "header" and not inside):
        return True
    if node.tag in ("html", "body", "main", "article", "h1") or not node.words:
        return False
    return bool(node.words & SIDE_WORDS) and not (inside and node.tag == "header") and not node.words & {"article", "content", "post", "entry"} - {"post"}


def blocks_of(node: Node) -> list[str]:
    """Texts of the blocks below node, in page order."""
    out: list[str] = []
    run: list[str] = []

    def flush() -> None:
        if run:
            text = SPACE.sub(" ", references.unescape("".join(run))).strip()
            if text:
                out.append(text)
            run.clear()

    stack: list[tuple[Node, Iterator, bool]] = [(node, iter(node.kids), node.tag in ("article", "main"))]
    while stack:
        own, kids, inside = stack[-1]
        for kid in kids:
            if isinstance(kid, str):
                run.append(kid)
                continue
            if is_side(kid, inside):
                flush()
                continue
            if kid.tag in BLOCKS:
                flush()
            stack.append((kid, iter(kid.kids), inside or kid.tag in ("article", "main")))
            break
        else:
            if own.tag in BLOCKS:
                flush()
            stack.pop()
    flush()
    return out


def masses(root: Node) -> dict[Node, tuple[float, int]]:
    """For each node outside of side parts: its text without links, less for nested containers, and the same in full."""
    order, stack = [], [(root, False, False)]
    while stack:
        x, inside, link = stack.pop()
        order.append((x, link))
        inside, link = inside or x.tag in ("article", "main"), link or x.tag == "a"
        stack += [(k, inside, link) for k in reversed(x.kids) if not isinstance(k, str) and not is_side(k, inside)]
    found: dict[Node, tuple[float, int]] = {}
    for x, link in reversed(order):  # children before parents
        own = 0 if link or x.tag == "a" else sum(len(k.strip()) for k in x.kids if isinstance(k, str))
        score, size = float(own), own
        for k in x.kids:
            if not isinstance(k, str) and k in found:
                score += found[k][0] * (DECAY if k.tag in CONTAINERS - {"section", "blockquote"} else 1.0)
                size += found[k][1]
        found[x] = (score, size)
    return found


def containers(root: Node, mass: dict | None = None) -> list[tuple[float, Node]]:
    """Score of each container: its text without links, more for telling names, less the deeper it lies in other containers."""
    found: list[tuple[float, Node]] = []
    for x, (score, _) in (masses(root) if mass is None else mass).items():
        if x.tag in CONTAINERS and score > 0:
            found.append(((3.0 if x.tag == "article" else 2.0 if x.tag == "main" or x.words & BODY_WORDS else 1.0) * score, x))
    return found


def whole(node: Node, mass: dict[Node, tuple[float, int]]) -> Node:
    """The article that a container is part of: the nearest article or else main around it, or the container that also holds its headline and other parts."""
    for tag in ("article", "main"):
        x: Node | None = node
        while x is not None and x.tag != tag:
            x = x.parent
        if x is not None:
            return x
    top, below = node, node
    while below.parent is not None:
        x = below.parent
        beside = [k for k in x.kids if not isinstance(k, str) and k is not below and k in mass and mass[k][1]]
        if any(mass[k][1] >= SIBLING * mass[top][1] if k.tag in CONTAINERS else k.tag in BLOCKS for k in beside):
            top = x
        below = x
    return top


def best(root: Node) -> tuple[float, Node] | None:
    """The article's container, and its share of the scores of the page's containers."""
    mass = masses(root)
    found = containers(root, mass)
    if not found:
        return None
    score, node = max(reversed(found), key=lambda x: x[0])  # back in page order, so that the first of equals wins
    return score / sum(f[0] for f in found), whole(node, mass)


def on_path(root: Node, path: str) -> Iterator[Node]:
    """Nodes on a path, in page order."""
    steps = path.split(">")
    stack = [(root, 0)]
    while stack:
        x, i = stack.pop()
        if x.step == steps[i]:
            if i + 1 == len(steps):
                yield x
            else:
                stack += [(k, i + 1) for k in reversed(x.kids) if not isinstance(k, str)]


def main_text(html: str | None, winning: list[str] = ()) -> str:
    """Text of the container on the first winning path that the page has, else of its best one."""
    if not html:
        return ""
    root = parse(html)
    top = best(root)
    own = top[1] if top else None
    if winning and (own is None or own.path not in winning):
        own = next((x for p in winning for x in on_path(root, p) if blocks_of(x)), own)
    return "\n\n".join(blocks_of(own if own is not None else root))


def votes(pages: DataFrame) -> DataFrame:
    """One vote a page: host, path of the article's container, share of the best score among the page's containers."""

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            hosts, paths, weights = [], [], []
            for host, html in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                top = best(parse(html.as_py() or ""))
                if top:
                    hosts.append(host)
                    paths.append(top[1].path)
                    weights.append(top[0])
            yield pa.RecordBatch.from_arrays([pa.array(hosts, pa.string()), pa.array(paths, pa.string()), pa.array(weights, pa.float64())], ["host", "path", "weight"])

    return pages.select(host_of(F.col("url")).alias("host"), F.col("html").cast("string").alias("html")).mapInArrow(score, VOTES)


def consensus(votes: DataFrame, share: float = 0.2) -> DataFrame:
    """(host, winning): paths with at least this share of their host's votes, best first; so at most 1/share paths a host."""
    by = votes.groupBy("host", "path").agg(F.sum("weight").alias("w"), F.count(F.lit(1)).alias("n"))
    all_of = F.sum("n").over(Window.partitionBy("host"))
    won = by.withColumn("total", all_of).where(F.col("n") >= share * F.col("total"))
    return won.groupBy("host").agg(F.transform(F.array_sort(F.collect_list(F.struct((-F.col("n")).alias("a"), (-F.round("w", 6)).alias("b"), "path"))), lambda x: x["path"]).alias("winning"))


def extract(pages: DataFrame, winners: DataFrame) -> DataFrame:
    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts = [main_text(h.as_py(), w or []) for h, w in zip(b.column(2), b.column(3).to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], ["page_id", "url", "text", "n_chars"])

    own = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", F.col("html").cast("string").alias("html"), host_of(F.col("url")).alias("host"))
    won = saved(winners, "winners")
    if won.limit(SENT_HOSTS + 1).count() <= SENT_HOSTS:
        both = own.join(F.broadcast(won), "host", "left")
    else:  # each host's paths go to every salt, so that the pages of a hot host are dealt out
        salts = won.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        both = own.withColumn("salt", F.pmod(F.xxhash64("page_id", "url"), F.lit(SALTS)).cast("int")).join(salts, ["host", "salt"], "left")
    return both.select("page_id", "url", "html", "winning").mapInArrow(read, TEXTS)


def extracted(pages: DataFrame) -> DataFrame:
    """(page_id, url, text, n_chars) of every page."""
    return extract(pages, consensus(votes(pages)))
