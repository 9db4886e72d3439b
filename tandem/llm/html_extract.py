"""Operator 4: main text of web pages by consensus host paths.

Every page scores its containers (how much running text hangs on them, less what
is links). The best container's path of generalised tag and class names is the
page's vote, or, if several have that path, the path of what holds them all; votes are summed per host and path in Spark, and every page is then
extracted by its host's winning path. A page without that path falls back on its
own best container.
"""

from __future__ import annotations

import html
import re
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from tandem.llm.common import table

#: Winning paths are broadcast up to this many hosts; beyond, the join shuffles.
BROADCAST_HOSTS = 100_000

#: A tag's attributes up to its end. No choice is ever taken back (`*+`), so a tag
#: costs one pass, closed or not; a quote counts only behind an equals sign.
_TAG = re.compile(r"""<(/?)([a-zA-Z][a-zA-Z0-9:-]*)((?:[^>="']|=\s*+"[^"]*+"|=\s*+'[^']*+'|[="'])*+)(>?)""")
_ATTRIBUTE = re.compile(r"""\b(class|id|role|hidden|aria-hidden|itemprop)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+)))?""", re.IGNORECASE)
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
_RAW = frozenset("script style noscript template textarea title iframe svg math noframes xmp".split())
_DROP = frozenset("nav footer aside form button select head menu dialog object audio video canvas map".split()) | _RAW
_BLOCK = frozenset("address article blockquote body center dd details dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main nav ol optgroup option p pre section summary table tbody td tfoot th thead tr ul caption aside head menu".split())
_CONTAINER = frozenset("body div article main section td".split())
_CLOSES = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}, "body": {"head"}}
_STOPS = {"li": {"ul", "ol"}, "dt": {"dl"}, "dd": {"dl"}, "tr": {"table"}, "td": {"table"}, "th": {"table"}, "option": {"select"}, "body": {"html"}}
#: Parts of class names, ids and roles that mark what isn't the article.
_NOISE = frozenset(
    "ad ads adv advert adverts advertisement advertising adsense adslot banner breadcrumb breadcrumbs byline-share comment comments commentlist disqus consent cookie cookies copyright footer footnav gdpr login masthead menu menubar modal nav navbar navigation newsletter notice notices alert pager pagination paywall popup promo promoted promotion recommended related respond sidebar signup share sharing skip social sponsor sponsored subscribe subscription tags taglist teaser toolbar topbar widget widgets replies reply discussion disclaimer outbrain taboola complementary contentinfo search".split()
)
_PAGE_NOISE = frozenset({"header", "site-header", "page-header"})
#: Names of what readers wrote; it can outweigh a short article.
_READERS = frozenset("comment comments commentlist disqus discussion replies reply respond".split())
_HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
_LETTERS = re.compile(r"[a-z]+")


class Node:
    __slots__ = ("tag", "name", "parent", "depth", "parts", "noise", "inner", "links", "score", "bonus", "suspect", "pure")

    def __init__(self, tag: str, name: str, parent: "Node | None", noise: bool, bonus: float):
        self.tag, self.name, self.parent, self.noise, self.bonus = tag, name, parent, noise, bonus
        self.depth = 0 if parent is None else parent.depth + 1
        self.parts: list = []
        self.inner = self.links = 0
        self.score = 0.0
        self.suspect: frozenset = frozenset()
        self.pure = False

    def path(self) -> str:
        names, node = [], self
        while node is not None:
            names.append(node.name)
            node = node.parent
        return "/".join(reversed(names))


def _in_article(node: Node | None) -> bool:
    while node is not None:
        if node.bonus > 1.0:
            return True
        node = node.parent
    return False


def _node(tag: str, attributes: str, parent: Node | None) -> Node:
    """Tags and hidden parts are noise at once; a noisy name is only a suspicion,
    which `_settle` drops or confirms when the whole page is known."""
    name, noise, bonus = tag, tag in _DROP or (parent is not None and parent.noise), 1.0
    suspect: set[str] = set()
    pure = False
    if tag in ("article", "main"):
        bonus = 1.5
    if tag == "header" and not noise and not _in_article(parent):
        suspect.add(tag)
        pure = True
    if attributes and "=" in attributes or "hidden" in attributes:
        for m in _ATTRIBUTE.finditer(attributes):
            key, value = m[1].lower(), (m[2] or m[3] or m[4] or "").strip().lower()
            if key == "class":
                kinds = sorted({re.sub(r"\d+", "#", k).replace("/", "|") for k in value.split()})
                name = ".".join([tag, *kinds])
            if key in ("class", "id", "role"):
                words = set(_LETTERS.findall(value)) | set(value.split())
                found: set[str] = set()
                if tag not in ("html", "body", "article", "main"):
                    found |= words & _NOISE
                if tag not in ("html", "body"):
                    found |= words & _PAGE_NOISE
                if tag == "article":
                    found |= words & {"comment", "comments", "related", "teaser", "promo", "sponsored", "reply"}
                if found:
                    suspect |= found
                    pure = pure or any(k in found or set(_LETTERS.findall(k)) <= found for k in value.split() if _LETTERS.search(k))
            if (key == "hidden" and not m[2]) or (key == "aria-hidden" and value == "true"):
                noise = True
            if (key == "itemprop" and value == "articlebody") or (key == "role" and value == "main"):
                bonus = 1.5
    node = Node(tag, name, parent, noise, bonus)
    if suspect and not noise:
        node.suspect, node.pure = frozenset(suspect), pure
    return node


def _settle(root: Node) -> None:
    """Decides which suspects are noise, with all that is in them.

    A layout wrapper is named after what stands in it or is absent from it, so a
    suspect is cleared if it holds most of the page's running text and its h1, or
    most of the text of articles, or, on a page without articles and if its name
    says more than noise, most running text. A header outside articles is the page's, unless it frames the
    h1 inside a container. Readers' parts need the h1, or that
    hardly anything runs beside them. If hardly any text runs outside suspects,
    those named like the largest are cleared together."""
    order, stack = [], [root]
    while stack:
        node = stack.pop()
        order.append(node)
        stack += [c for c in node.parts if isinstance(c, Node) and not c.noise]
    runs: dict[Node, int] = {}  # running text, suspects included
    plain: dict[Node, int] = {}  # the same outside inner suspects and articles
    h1: set[Node] = set()
    for node in reversed(order):
        run = free = 0
        for c in node.parts:
            if isinstance(c, str):
                run += len(c.strip())
                free += len(c.strip())
            elif c is not None and not c.noise:
                run += runs[c]
                if not c.suspect and c.bonus == 1.0:
                    free += plain[c]
                if c in h1:
                    h1.add(node)
        if node.tag == "h1" and (run or node.parts):
            h1.add(node)
        if node.tag == "a" or node.tag in _HEADINGS:
            run = free = 0
        runs[node], plain[node] = run, free
    suspects = [n for n in order if n.suspect]
    articles = {n: plain[n] for n in order if n.bonus > 1.0 and not n.suspect and plain[n]}
    held: dict[Node, int] = {}  # text of articles in a suspect
    for node, amount in articles.items():
        up = node.parent
        while up is not None:
            if up.suspect:
                held[up] = held.get(up, 0) + amount
            up = up.parent
    page, all_articles = runs[root], sum(articles.values())

    def cleared(node: Node) -> bool:
        if node.tag == "header" and node.suspect <= {"header"} and node in h1:
            up = node.parent
            while up.tag not in _CONTAINER and up.parent is not None:
                up = up.parent
            if up.tag not in ("body", "#"):
                return True  # a heading's frame beside the text; the page's own header hangs on the body
        most, readers = 2 * runs[node] > page, not node.suspect.isdisjoint(_READERS)
        alone = 10 * runs[node] >= 9 * page > 0
        if most and node in h1:
            return True
        if all_articles:
            return 2 * held.get(node, 0) > all_articles and (not readers or alone)
        return most and not node.pure and (not readers or alone)

    for node in suspects:
        if cleared(node):
            node.suspect = frozenset()
    kept, stack, outer = 0, [root], []
    while stack:
        node = stack.pop()
        if node.suspect:
            outer.append(node)
            continue
        kept += sum(len(c.strip()) for c in node.parts if isinstance(c, str)) if node.tag != "a" and node.tag not in _HEADINGS else 0
        stack += [c for c in node.parts if isinstance(c, Node) and not c.noise and node.tag != "a" and node.tag not in _HEADINGS]
    mixed = [n for n in outer if not n.pure and n.suspect.isdisjoint(_READERS)]
    if mixed and 10 * kept <= page:
        words = max(mixed, key=lambda n: runs[n]).suspect
        for node in suspects:
            if node.suspect == words and not node.pure:
                node.suspect = frozenset()
    for node in order:  # parents come first
        node.noise = node.noise or bool(node.suspect) or (node.parent is not None and node.parent.noise)


def parse(page: str) -> tuple[Node, list[Node]]:
    """A forgiving tree of a page, and its containers in page order. Markup that
    the page's end cuts off is dropped; the time is linear in the page's length."""
    root = Node("#", "#", None, False, 1.0)
    stack, containers, at, n = [root], [], 0, len(page)
    opened: Counter = Counter()  # tags on the stack
    suspects = False

    def leave(k: int) -> None:
        opened.subtract(node.tag for node in stack[k:])
        del stack[k:]

    while at < n:
        low = page.find("<", at)
        if low < 0:
            stack[-1].parts.append(page[at:])
            break
        if low > at:
            stack[-1].parts.append(page[at:low])
        if page[low + 1 : low + 2] in ("!", "?"):
            end, wide = (page.find("-->", low + 4), 3) if page.startswith("<!--", low) else (-1, 0)
            if not wide and page.startswith("<![CDATA[", low) and (end := page.find("]]>", low)) >= 0:
                stack[-1].parts.append(page[low + 9 : end])
                wide = 3
            if not wide:
                end, wide = page.find(">", low), 1
            if end < 0:
                break
            at = end + wide
            continue
        m = _TAG.match(page, low)
        if m is None:
            stack[-1].parts.append("<")
            at = low + 1
            continue
        if not m[4]:
            break
        at = m.end()
        tag = m[2].lower()
        if m[1]:
            for k in range(len(stack) - 1, 0, -1) if opened[tag] > 0 else ():
                if stack[k].tag == tag:
                    leave(k)
                    break
                if tag not in _BLOCK and stack[k].tag in _CONTAINER:
                    break  # a stray inline end doesn't close a container
            continue
        if tag in _RAW and not m[3].endswith("/"):
            end = re.compile(rf"</{tag}\s*>", re.IGNORECASE).search(page, at)
            at = end.end() if end else n
            continue
        if tag in _BLOCK and opened["p"] > 0:
            for k in range(len(stack) - 1, 0, -1):  # a paragraph ends where a block begins
                if stack[k].tag == "p":
                    leave(k)
                    break
                if stack[k].tag in _BLOCK:
                    break
        if tag in _CLOSES and any(opened[t] > 0 for t in _CLOSES[tag]):
            for k in range(len(stack) - 1, 0, -1):
                if stack[k].tag in _CLOSES[tag]:
                    leave(k)
                    break
                if stack[k].tag in _STOPS[tag]:
                    break
        if tag in _VOID:
            stack[-1].parts.append(" " if tag in ("br", "wbr") else None if tag == "hr" else "")
            continue
        node = _node(tag, m[3], stack[-1])
        stack[-1].parts.append(node)
        suspects = suspects or bool(node.suspect)
        if not m[3].endswith("/") or tag in _BLOCK:
            stack.append(node)
            opened[tag] += 1
        if tag in _CONTAINER and not node.noise:
            containers.append(node)
    if suspects:
        _settle(root)
        containers = [c for c in containers if not c.noise]
    return root, containers


def _measure(root: Node) -> None:
    """Text and link text of every node; running text scores for the containers
    it hangs on: wholly for the nearest, half for the next."""
    order, stack = [], [root]
    while stack:
        node = stack.pop()
        order.append(node)
        stack += [c for c in node.parts if isinstance(c, Node) and not c.noise]
    for node in reversed(order):
        own = 0
        for c in node.parts:
            if isinstance(c, str):
                own += len(c.strip())
            elif c is not None and not c.noise:
                node.inner += c.inner
                node.links += c.links
        node.inner += own
        if node.tag == "a":
            node.links = node.inner
        if node.tag in ("p", "pre", "blockquote", "h1", "h2", "h3", "h4", "h5", "h6", "li", "figcaption", "dd", "dt") or (node.tag in _CONTAINER and own):
            amount = node.inner if node.tag not in _CONTAINER else own
            if node.tag in ("h1", "h2", "h3", "h4", "h5", "h6", "li"):
                amount *= 0.5
            amount *= 1 - node.links / max(1, node.inner)
            up, share = (node if node.tag in _CONTAINER else node.parent), 1.0
            while up is not None and share > 0.1:
                if up.tag in _CONTAINER:
                    up.score += share * amount
                    share *= 0.5
                up = up.parent


def _common(root: Node, nodes: list[Node]) -> Node:
    """The lowest container (or the root) that holds all nodes; a single one is its own."""
    if len(nodes) == 1:
        return nodes[0]
    shared: list[Node] | None = None
    for node in nodes:
        line = []
        while node is not None:
            line.append(node)
            node = node.parent
        line.reverse()
        if shared is None:
            shared = line
            continue
        n = 0
        while n < min(len(shared), len(line)) and shared[n] is line[n]:
            n += 1
        shared = shared[:n]
    return next((n for n in reversed(shared) if n.tag in _CONTAINER), root)


def _whole(root: Node, containers: list[Node], path: str | None) -> Node | None:
    """What holds every container of a path that has text besides links; None if
    no container has the path. Needs `_measure`."""
    if path == root.name:
        return root
    depth = -1 if path is None else path.count("/")
    found = [c for c in containers if c.depth == depth and path.endswith(c.name) and c.path() == path]
    if len(found) > 1:
        found = [c for c in found if c.inner > c.links] or found
    return _common(root, found) if found else None


def _best(root: Node, containers: list[Node]) -> Node | None:
    """The page's best container, or what holds all those of the same path."""
    best = max(containers, key=lambda c: c.score * c.bonus, default=None)
    return None if best is None or best.score <= 0 else _whole(root, containers, best.path())


def best_container(page: str) -> tuple[str | None, float]:
    root, containers = parse(page)
    _measure(root)
    best = _best(root, containers)
    return (None, 0.0) if best is None else (best.path(), best.score)


def _blocks(node: Node) -> list[str]:
    """Blocks of text in page order."""
    blocks: list[str] = []
    run: list[str] = []

    def close() -> None:
        text = " ".join(html.unescape("".join(run)).split())
        if text:
            blocks.append(text)
        run.clear()

    stack: list = [iter(node.parts)]
    ends: list[bool] = [True]
    while stack:
        part = next(stack[-1], stack)
        if part is stack:
            stack.pop()
            if ends.pop():
                close()
        elif part is None:
            close()
        elif isinstance(part, str):
            run.append(part)
        elif not part.noise:
            block = part.tag in _BLOCK
            if block:
                close()
            stack.append(iter(part.parts))
            ends.append(block)
    return blocks


def extract(page: str, path: str | None) -> str:
    """Main text by a host's path, or by the page's own best container."""
    root, containers = parse(page)
    _measure(root)
    chosen = _whole(root, containers, path) or _best(root, containers) or root
    return "\n".join(_blocks(chosen))


def _votes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        sums: dict[tuple, list] = {}
        for host, page in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            path, _ = best_container(page.as_py() or "")
            if path is not None:
                sums.setdefault((host, path), [0])[0] += 1
        keys = list(sums)
        yield pa.RecordBatch.from_arrays([pa.array([k[0] for k in keys], pa.string()), pa.array([k[1] for k in keys], pa.string()), pa.array([sums[k][0] for k in keys], pa.int64())], names=["host", "path", "votes"])


def _extracted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        at, step = 0, 256
        while at < batch.num_rows:
            part = batch.slice(at, step)
            texts = [extract(page.as_py() or "", path) for page, path in zip(part.column(2), part.column(3).to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64()), part.column(3)], names=["page_id", "url", "text", "n_chars", "path"])
            at += step


def host_of(url) -> F.Column:
    return F.coalesce(F.lower(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/@?#]*@)?([^/:?#]+)", 1)), F.lit(""))


def host_paths(pages: DataFrame) -> DataFrame:
    """(host, path, votes): the path that most pages of a host vote for; ties to
    the path first in code-point order."""
    voted = pages.select("host", "html").mapInArrow(_votes, "host string, path string, votes long").groupBy("host", "path").agg(F.sum("votes").alias("votes"))
    best = F.row_number().over(W.partitionBy("host").orderBy(F.desc("votes"), "path"))
    return voted.withColumn("r", best).filter("r = 1").drop("r")


def main_text(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """page_id, url, text, n_chars, path (the host's) of every row. A null or
    empty page has empty text; a page of any length is read whole, and what its end
    cuts off inside a tag or comment is no text; pages without a host, null urls
    among them, vote together; a null id stays null; repeated rows stay, with equal
    results; other columns are ignored; an empty table gives no rows."""
    rows = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).alias("url"), F.col(html_col).alias("html")).withColumn("host", host_of(F.col("url")))
    from tandem.sources.scratch import Scratch

    winners = Scratch(pages.sparkSession, "host-paths").keep(host_paths(rows).select("host", "path"))
    if winners.limit(BROADCAST_HOSTS + 1).count() <= BROADCAST_HOSTS:
        winners = F.broadcast(winners)
    joined = rows.join(winners, "host", "left").select("page_id", "url", "html", "path")
    return joined.mapInArrow(_extracted, "page_id long, url string, text string, n_chars long, path string")


def op4_html_extract(spark: SparkSession, sf_dir: str) -> DataFrame:
    return main_text(table(spark, sf_dir, "pages"))
