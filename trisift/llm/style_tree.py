"""Main text of web pages by a style tree of each site.

The element trees of a host's pages are merged by path (tags with their classes, ids and roles); pages of
equal content count once. A path's presentation style is the sequence of its children's kinds, its content
the text below it; over all its places both have an entropy (to the base of the number of places). A node's
importance joins the two, the more styles the less content adds, and is at least that of its content. A
block of text that stands on n of the m pages with its path has importance 1 - log n / log m.

What HTML says is a prior: text in a marked article or main part is held for important (headings,
paragraphs, lists, quotes and tables more than boxes), names of which a part tells of menus or adverts
(`related-work`) make a little less likely. Importance is the mean of the prior and of what the tree says, the
prior weighing FIRM + (1 - FIRM) / (2 m - 1). Branches and blocks below THRESHOLD go: on many pages
what nearly all of them repeat goes from within the article too, and what varies stays.

Beside the content are, whatever their importance, elements that by tag, role, whole class or whole id are
menus, headers, footers, sidebars, notices, adverts, forms, reader comments, scripts or hidden; what stands
outside the main part where a page marks one; and elsewhere list entries, cells and boxes that are mostly
links. This is what a factor below the threshold would do; so they don't enter the tree.

Each page is parsed once, into a written table of its blocks and paths (hashes). Counts by (host, path,
feature) are summed before the shuffle; what a host's tree condemns is sent back as hashes, by a broadcast if
that is small (counted) or else by a join in which large hosts are salted. No host's pages are gathered
anywhere.

Defined cases: null html is an empty page; a null url is a host of its own; markup that ends early is
closed at its end, a tag that ends early is dropped; repeated rows, and pages of one host whose content is
equal, count as one page; an empty table gives an empty result; further columns are not read.
"""

from __future__ import annotations

import html as entities
import re
from collections.abc import Iterator

import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import arrow_map, written

THRESHOLD, ATTENUATION, FIRM = 0.3, 0.9, 0.28
#: Priors: text and boxes of a marked main part, other elements, those of suspicious names.
MAIN, BOX, OPEN, SUSPECT = 1.0, 0.75, 0.5, 0.3
BROADCAST_HASHES, SALT_PAGES = 500_000, 20_000
#: Characters of html of which results are held before they are sent on.
HELD = 1 << 21

_TAG = re.compile(r"""<!--.*?(?:-->|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>"']++|"[^"]*+"|'[^']*+')*+)(>)|<[a-zA-Z/][^>]*(?:>|\Z)|<[!?][^>]*(?:>|\Z)""", re.S)
_ATTRIBUTE = re.compile(r"""([^\s=/"'>]+)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]+)))?""")
_SPLIT = re.compile(r"[^a-z]+")

#: Element names of HTML, by what is done with them.
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
_RAW = frozenset("script style title textarea noscript template iframe noembed noframes xmp".split())
_INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr img".split())
_CLOSES_P = frozenset("address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr main menu nav ol p pre section table ul".split())
_PROSE = frozenset("p h1 h2 h3 h4 h5 h6 ul ol li dl dt dd blockquote pre table caption thead tbody tfoot tr td th figure figcaption".split())
_TOLD = frozenset("p h1 h2 h3 h4 h5 h6 blockquote pre".split())
_NEVER = frozenset("nav footer aside form script style noscript template iframe object svg canvas audio video button select option label input textarea menu dialog head title".split())
_SELF_CLOSING = {"li": ("li", ("ul", "ol", "menu")), "dt": ("dt dd", ("dl",)), "dd": ("dt dd", ("dl",)), "tr": ("tr td th", ("table",)), "td": ("td th", ("tr", "table")), "th": ("td th", ("tr", "table")), "option": ("option", ("select",))}
_ROLES_OUT = frozenset("navigation banner contentinfo complementary search alert alertdialog dialog menu menubar toolbar form".split())
_NAMES_OUT = frozenset(
    "ad ads adv advert adverts advertisement advertising sponsor sponsored promo promotion banner nav navbar navigation menu breadcrumb breadcrumbs sidebar side rail aside footer comment comments commentlist disqus reply replies respond cookie cookies consent gdpr notice notices notification alert popup modal overlay newsletter subscribe subscription signup login share sharing social related recommended widget pagination pager toolbar masthead skip".split()
)
#: Words that tell only of an element's form or place; a name of these and at least one of the
#: above is a whole name of what is beside the content.
_NAMES_FORM = frozenset("area bar block box btn button buttons bottom col column container content details fixed global group item items left link links list main panel primary right row secondary section site slot sticky strip top unit wrap wrapper page post posts article articles story stories news form".split())
_NAMES_HEADER = frozenset(("header", "topbar", "masthead"))


class Node:
    __slots__ = ("tag", "kind", "out", "main", "suspect", "children")

    def __init__(self, tag: str, attributes: str):
        self.tag, self.children = tag, []
        self.kind, self.out, self.main, self.suspect = tag, tag in _NEVER, tag in ("article", "main"), False
        if attributes and attributes != "/":
            self._read({m[1].lower(): m[2] or m[3] or m[4] or "" for m in _ATTRIBUTE.finditer(attributes)})

    def _read(self, a: dict[str, str]) -> None:
        names, role = f"{a.get('class', '')} {a.get('id', '')}".lower().split(), a.get("role", "").lower()
        if names or role:
            self.kind = ".".join([self.tag, *sorted(re.sub(r"\d+", "", n) for n in names), role])
        parts = [{w for w in _SPLIT.split(n) if w} for n in names]
        beside = any(p & _NAMES_OUT and p <= _NAMES_OUT | _NAMES_FORM for p in parts)
        if self.tag not in ("html", "body") and (beside or role in _ROLES_OUT or "hidden" in a or a.get("aria-hidden") == "true" or re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", a.get("style", ""))):
            self.out = True
        elif self.tag in ("div", "section") and any(p & _NAMES_HEADER and p <= _NAMES_HEADER | _NAMES_FORM for p in parts):
            self.out = True
        self.suspect = self.tag not in ("html", "body") and any(p & _NAMES_OUT for p in parts)
        if role in ("main", "article") or a.get("itemprop", "") == "articleBody":
            self.main = True
        self.main = self.main and not self.out  # a reader's comment may be an article of its own


def parse(text: str) -> Node:
    """The element tree; forgiving as browsers are."""
    root = Node("#root", "")
    stack, at, low = [root], 0, None
    while True:
        m = _TAG.search(text, at)
        if m is None:
            if at < len(text):
                stack[-1].children.append(text[at:])
            return root
        if m.start() > at:
            stack[-1].children.append(text[at : m.start()])
        at = m.end()
        name = m[2]
        if not name or not m[4]:
            continue
        name = name.lower()
        if m[1]:
            if name in ("p", "br") and not any(n.tag == name for n in stack):
                stack[-1].children.append("\n")
            for k in range(len(stack) - 1, 0, -1):
                if stack[k].tag == name:
                    del stack[k:]
                    break
                if stack[k].tag in ("article", "main", "body", "td", "th") and name in _INLINE:
                    break
            continue
        if name in _CLOSES_P:
            for k in range(len(stack) - 1, 0, -1):
                if stack[k].tag == "p":
                    del stack[k:]
                    break
                if stack[k].tag not in _INLINE:
                    break
        elif name in _SELF_CLOSING:
            closes, within = _SELF_CLOSING[name]
            for k in range(len(stack) - 1, 0, -1):
                if stack[k].tag in within:
                    break
                if stack[k].tag in closes.split():
                    del stack[k:]
                    if name != "tr":
                        break
        node = Node(name, m[3])
        stack[-1].children.append(node)
        if name in _VOID:
            continue
        if name in _RAW:
            low = text.lower() if low is None or len(low) != len(text) else low
            end = low.find(f"</{name}", at) if len(low) == len(text) else -1
            if end < 0:
                found = re.compile(f"</{name}", re.I).search(text, at)
                end = found.start() if found else len(text)
            close = text.find(">", end)
            at = len(text) if close < 0 else close + 1
            continue
        if not m[3].endswith("/") or name not in ("svg", "path"):
            stack.append(node)


def _hash(*parts: str) -> int:
    return xxhash.xxh64_intdigest("\x00".join(parts)) - (1 << 63)


_ODD, _ALL = 0x9E3779B97F4A7C15, (1 << 64) - 1


class Page:
    """A page's open nodes (in order; parent: the number of the one above, -1 for the first) and open blocks
    (texts between block boundaries, each in a node): those that aren't beside the content."""

    __slots__ = ("path", "parent", "style", "content", "prior", "text", "node", "feature", "likely")

    def __init__(self) -> None:
        for name in self.__slots__:
            setattr(self, name, [])


def _has(node: Node, test) -> bool:
    todo = [node]
    while todo:
        n = todo.pop()
        if test(n):
            return True
        todo += [c for c in n.children if not isinstance(c, str)]
    return False


def _free_main(root: Node) -> bool:
    """Whether a main part stands in nothing that goes."""
    todo = [root]
    while todo:
        n = todo.pop()
        if n.main:
            return True
        todo += [c for c in n.children if not isinstance(c, str) and not c.out]
    return False


def read(text: str) -> Page:
    """The page's open nodes and blocks."""
    page, buffer = Page(), []
    root = parse(text)
    free = _free_main(root)
    marked = free or _has(root, lambda n: n.main)
    sums = [0]  # running sums that tell the content between two blocks

    def flush(node: int, main: bool, tag: str, suspect: bool) -> None:
        if not buffer:
            return
        joined = " ".join(entities.unescape("".join([t for t, _ in buffer])).split())
        size = sum(len(t) for t, _ in buffer)
        linked = sum(len(t) for t, a in buffer if a)
        buffer.clear()
        if not joined or node < 0 or (marked and not main) or (not marked and linked > 0.5 * size and tag not in _TOLD):
            return
        page.text.append(joined)
        page.node.append(node)
        page.feature.append(_hash(str(page.path[node]), joined))
        page.likely.append(MAIN if main and tag in _PROSE else BOX if main else SUSPECT if suspect else OPEN)
        sums.append((sums[-1] * _ODD + page.feature[-1]) & _ALL)

    # an explicit stack: pages may nest deeper than Python's calls. Node -1: beside the content
    todo: list[tuple] = [("in", root, -2, False, False, False)]
    first: list[int] = []
    while todo:
        what, it, node, main, suspect, linked = todo.pop()
        if what == "text":
            buffer.append((it, linked))
        elif what == "flush":
            flush(node, main, it, suspect)
        elif what == "end":
            i, n = first[node], len(sums) - 1
            page.content[node] = ((sums[n] - sums[i] * pow(_ODD, n - i, 1 << 64)) & _ALL) - (1 << 63)
        else:
            block = it.tag not in _INLINE or it.main or it.out
            if block and node != -1:
                above = node if node >= 0 else -1
                kinds = []
                for c in it.children:
                    if not isinstance(c, str) and c.tag not in _INLINE and (not kinds or kinds[-1] != c.kind):
                        kinds.append(c.kind)
                node = len(page.path)
                page.path.append(_hash(str(page.path[above]), it.kind) if above >= 0 else _hash(it.kind))
                page.parent.append(above)
                page.style.append(_hash(*kinds) if kinds else 0)
                page.content.append(0)
                page.prior.append(MAIN if main and it.tag in _PROSE else BOX if main else SUSPECT if suspect else OPEN)
                first.append(len(sums) - 1)
            later: list[tuple] = []
            for c in it.children:
                if isinstance(c, str):
                    later.append(("text", c, node, main, suspect, linked))
                elif c.tag in _INLINE and not c.main and not c.out:
                    later.append(("in", c, node, main, suspect, linked or c.tag == "a"))
                elif c.tag == "br":
                    later.append(("text", "\n", node, main, suspect, linked))
                else:
                    gone = node == -1
                    if c.out:
                        # a page may wrap its main part in a form or the like; comments may hold articles
                        gone = gone or free or not _has(c, lambda n: n.main)
                    elif c.tag == "header":
                        # a page's header goes; an article's own, with its heading, is part of it
                        gone = gone or not (main and _has(c, lambda n: n.tag in ("h1", "h2", "h3", "h4", "h5", "h6")))
                    later.append(("flush", it.tag, node, main, suspect, linked))
                    if c.tag not in _RAW and c.tag not in _VOID:
                        inner = -1 if gone else node
                        later.append(("in", c, inner, main or c.main, suspect or c.suspect, linked))
            if block:
                later.append(("flush", it.tag, node, main, suspect, linked))
                if node >= 0:
                    later.append(("end", None, node, main, suspect, linked))
            todo += later[::-1]
    return page


def host_of(url: Column) -> Column:
    return F.lower(F.nullif(F.regexp_extract(url, r"^(?:[a-zA-Z][\w+.-]*:)?//(?:[^/?#@]*@)?([^/:?#]+)", 1), F.lit("")))


PAGE = "page_id long, url string, host string, page_hash long, path array<long>, parent array<int>, style array<long>, content array<long>, prior array<double>, text array<string>, node array<int>, feature array<long>, likely array<double>"
_TYPES = {"path": pa.int64(), "parent": pa.int32(), "style": pa.int64(), "content": pa.int64(), "prior": pa.float64(), "text": pa.string(), "node": pa.int32(), "feature": pa.int64(), "likely": pa.float64()}


def _parsed(b: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
    pages: list[Page] = []
    first = size = 0

    def out(last: int) -> pa.RecordBatch:
        whole = pa.array([p.content[0] for p in pages], pa.int64())
        own = [b[c].slice(first, last - first) for c in ("page_id", "url", "host")]
        columns = [pa.array([getattr(p, k) for p in pages], pa.list_(t)) for k, t in _TYPES.items()]
        return pa.record_batch([*own, whole, *columns], names=["page_id", "url", "host", "page_hash", *_TYPES])

    for k, html in enumerate(b["html"]):
        text = html.as_py() or ""
        pages.append(read(text))
        size += len(text)
        if size >= HELD:
            yield out(k + 1)
            pages, first, size = [], k + 1, 0
    if pages:
        yield out(b.num_rows)


def parsed(pages: DataFrame) -> DataFrame:
    """The pages' open nodes and blocks, parsed once and written."""
    d = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", host_of(F.col("url")).alias("host"), "html")
    return written(arrow_map(d, _parsed, PAGE), "pages")


def _entropy(n: str, places: Column) -> Column:
    """Entropy, to the base of the number of places, of shares n / places summed over a group; 1 for one place."""
    return F.when(places < 2, 1.0).otherwise(F.greatest(F.lit(0.0), 1 - F.sum(F.col(n) * F.log(n)) / (places * F.log(places))))


def _posterior(prior: Column, stat: Column, m: Column) -> Column:
    firm = FIRM + (1 - FIRM) / (2 * m - 1)
    return firm * prior + (1 - firm) * stat


def nodes(trees: DataFrame) -> DataFrame:
    """(host, path, m, style, content, importance) of the nodes of each host's tree, from pages that are
    distinct in their content."""
    pages = trees.select("host", F.explode(F.array_distinct("path")).alias("path")).groupBy("host", "path").agg(F.count("*").alias("m"))
    places = trees.select("host", F.explode(F.arrays_zip("path", "style", "content", "prior")).alias("x")).select("host", "x.*")
    sums = {}
    for feature in ("style", "content"):
        counts = places.groupBy("host", "path", feature).agg(F.count("*").alias("n"), F.max("prior").alias("prior"))
        sums[feature] = counts.groupBy("host", "path").agg(_entropy("n", F.sum("n")).alias(feature), F.count("*").alias("kinds"), F.max("prior").alias("prior"))
    s, c = sums["style"].withColumnRenamed("host", "h"), sums["content"].drop("kinds", "prior").withColumnRenamed("host", "h")
    both = s.join(c, s["h"].eqNullSafe(c["h"]) & (s["path"] == c["path"])).select(s["h"], s["path"].alias("p"), "style", "content", "kinds", "prior")
    joined = pages.join(both, F.col("host").eqNullSafe(F.col("h")) & (F.col("path") == F.col("p")))
    own = F.pow(F.lit(ATTENUATION), F.col("kinds"))
    composite = F.greatest("content", (1 - own) * F.col("style") + own * F.col("content"))
    return joined.select("host", "path", "m", "style", "content", _posterior(F.col("prior"), composite, F.col("m")).alias("importance"))


def blocks(trees: DataFrame, held: DataFrame) -> DataFrame:
    """(host, feature, n, m, importance) of the blocks that stand on several of a host's distinct pages."""
    own = F.transform(F.arrays_zip("node", "feature", "likely"), lambda x: F.struct(F.element_at("path", x["node"] + 1).alias("path"), x["feature"].alias("feature"), x["likely"].alias("prior")))
    each = trees.select("host", F.explode(F.array_distinct(own)).alias("x")).select("host", "x.*")
    counts = each.groupBy("host", "path", "feature").agg(F.count("*").alias("n"), F.max("prior").alias("prior")).where("n > 1")
    m = held.select(F.col("host").alias("h"), F.col("path").alias("p"), "m")
    joined = counts.join(m, F.col("host").eqNullSafe(F.col("h")) & (F.col("path") == F.col("p")))
    return joined.select("host", "feature", "n", "m", _posterior(F.col("prior"), 1 - F.log("n") / F.log("m"), F.col("m")).alias("importance"))


def condemned(pages: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """(host, pages, low array<long>) from parsed pages: hashes of the paths and of the blocks whose
    importance is below the threshold, for hosts that have any."""
    trees = pages.select("host", "page_hash", *(c for c in _TYPES if c not in ("text", "parent"))).dropDuplicates(["host", "page_hash"])
    trees = written(trees, "trees")
    held = written(nodes(trees), "nodes")
    low = held.where(F.col("importance") < threshold).select("host", F.col("path").alias("hash"))
    low = low.unionByName(blocks(trees, held).where(F.col("importance") < threshold).select("host", F.col("feature").alias("hash")))
    low = low.groupBy("host").agg(F.collect_set("hash").alias("low")).withColumnRenamed("host", "h")
    totals = pages.groupBy("host").agg(F.count("*").alias("pages"))
    return totals.join(low, F.col("host").eqNullSafe(F.col("h"))).select("host", "pages", "low")


def main_text(path: list[int], parent: list[int], text: list[str], node: list[int], feature: list[int], low: frozenset[int]) -> str:
    """The blocks that stay, joined by a space, where the host's tree condemns the hashes of low."""
    if not low:
        return " ".join(text)
    bad: list[bool] = []
    for p, above in zip(path, parent, strict=True):
        bad.append(p in low or (above >= 0 and bad[above]))
    return " ".join([t for t, k, f in zip(text, node, feature, strict=True) if not bad[k] and f not in low])


EXTRACTED = "page_id long, url string, text string, n_chars long, host string"


def extract(pages: DataFrame, threshold: float = THRESHOLD, broadcast_hashes: int = BROADCAST_HASHES, salt_pages: int = SALT_PAGES) -> DataFrame:
    """(page_id, url, text, n_chars, host): the main text of each page."""
    d = parsed(pages)
    trees = written(condemned(d, threshold), "condemned")
    d = d.select("page_id", "url", "host", "path", "parent", "text", "node", "feature")
    n = trees.agg(F.coalesce(F.sum(F.size("low") + 1), F.lit(0))).first()[0]
    if n <= broadcast_hashes:
        joined = d.join(F.broadcast(trees.select(F.col("host").alias("h"), "low")), F.col("host").eqNullSafe(F.col("h")), "left")
    else:
        # at most all pages / salt_pages hosts are large, which is what the broadcast holds
        large = F.broadcast(trees.where(F.col("pages") > salt_pages).select(F.col("host").alias("lh"), F.ceil(F.col("pages") / salt_pages).alias("salts")))
        left = d.join(large, F.col("host").eqNullSafe(F.col("lh")), "left").withColumn("salt", F.when(F.col("salts").isNull(), F.lit(0).cast("long")).otherwise(F.pmod(F.xxhash64("page_id", "url"), F.col("salts"))))
        right = trees.select(F.col("host").alias("h"), "low", F.explode(F.sequence(F.lit(0).cast("long"), F.when(F.col("pages") > salt_pages, F.ceil(F.col("pages") / salt_pages) - 1).otherwise(F.lit(0).cast("long")))).alias("s"))
        joined = left.join(right, F.col("host").eqNullSafe(F.col("h")) & (F.col("salt") == F.col("s")), "left")

    def run(b: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        sets: dict[str | None, frozenset[int]] = {}
        texts = []
        for k, host in enumerate(b["host"].to_pylist()):
            if host not in sets:
                sets[host] = frozenset(b["low"][k].as_py() or ())
            texts.append(main_text(*(b[c][k].as_py() for c in ("path", "parent", "text", "node", "feature")), sets[host]))
        yield pa.record_batch([b["page_id"], b["url"], pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64()), b["host"]], names=["page_id", "url", "text", "n_chars", "host"])

    return arrow_map(joined.select("page_id", "url", "host", "path", "parent", "text", "node", "feature", "low"), run, EXTRACTED)
