"""Main text of web pages by wrapper induction over the pages of a host.

Every page becomes a tree; runs of equal siblings fold into one repeated node, which gives a small skeleton. Simple tree matching aligns
the skeletons of a host into one template; text that stands in the same template slot with the same content on nearly all pages
of the host belongs to the wrapper, and slots that vary hold content. What varies but is a menu, header, footer, sidebar, notice,
advert, form or reader comment by its tag, role or name goes as well, so hosts with one page work too.
"""

from __future__ import annotations

import json
import re
from dataclasses import dataclass, field
from functools import lru_cache
from html import unescape

import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathfold.llm.common import cut, drop_path, ship, table

DEEPEST, ALIGNED, CONSTANT_SHARE, LEAST_PAGES, OWN_SHARE, SALTS = 120, 160_000, 0.8, 3, 0.3, 16
BROADCAST_BYTES = 48 << 20
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style title textarea xmp noembed noframes iframe".split())
INLINE = frozenset("a abbr acronym b bdi bdo big br cite code data del dfn em font i img ins kbd label mark q s samp small span strike strong sub sup time tt u var wbr".split())
CLOSES = {
    "li": ({"li"}, {"ul", "ol", "menu"}), "dt": ({"dt", "dd"}, {"dl"}), "dd": ({"dt", "dd"}, {"dl"}), "tr": ({"tr", "td", "th"}, {"table"}),
    "td": ({"td", "th"}, {"tr", "table"}), "th": ({"td", "th"}, {"tr", "table"}), "option": ({"option"}, {"select"}), "body": ({"head"}, set()),
}
DROPPED_TAGS = frozenset("script style title noscript template iframe object svg canvas nav footer aside form button select textarea input dialog menu head noembed noframes xmp option datalist audio video map".split())
DROPPED_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar toolbar".split())
DROPPED_NAMES = frozenset(
    "ad ads adv advert adverts advertisement advertising adsense banner sponsor sponsored sponsors promo promotion promoted sidebar side menu menus nav navbar navigation navi breadcrumb breadcrumbs footer foot "
    "masthead topbar cookie cookies gdpr consent notice notices alert popup modal overlay newsletter subscribe subscription signup login share sharing social related recommended recommendations comment comments commentlist "
    "reply replies respond disqus discussion widget widgets toolbar pagination pager skip copyright disclaimer legal search searchbox".split()
)
HEADER_NAMES = frozenset("header head".split())
MAIN_NAMES = frozenset("article content post entry story main".split())
TAGS = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[(.*?)(?:\]\]>|\Z)|<[!?][^>]*>|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)>", re.S)
ATTRIBUTES = re.compile(r"([^\s=\"'<>/]+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?")
NAME_PARTS = re.compile(r"[A-Z]?[a-z]+|[A-Z]+(?![a-z])")


@dataclass(slots=True)
class Node:
    tag: str
    name: str = ""  # class and id, cut as the label shows them
    dropped: bool = False
    main: int = 0  # 2: an article, 1: another sign of the main region
    header: bool = False
    children: list = field(default_factory=list)  # Node or str


@lru_cache(maxsize=50_000)
def _traits(tag: str, attributes: str) -> tuple[str, bool, int, bool]:
    """Name, whether dropped, main region rank and whether a header."""
    got = {}
    for m in ATTRIBUTES.finditer(attributes):
        got.setdefault(m[1].lower(), unescape(m[2] or m[3] or m[4] or ""))
    name = " ".join(x for x in (got.get("class", ""), got.get("id", "")) if x)
    parts = {p.lower() for p in NAME_PARTS.findall(name)}
    name = " ".join(re.sub(r"\d+", "0", name).split())[:60]
    role = got.get("role", "").lower()
    wide = tag in ("html", "body", "article", "main") or role == "main"
    hidden = "hidden" in got or got.get("aria-hidden", "").lower() == "true" or re.search(r"display\s*:\s*none", got.get("style", ""), re.I) is not None
    ranked_main = tag == "article" or got.get("itemprop") == "articleBody"
    named = bool(parts & DROPPED_NAMES) and not wide and not (tag in INLINE and tag not in ("a", "span"))
    bad = hidden or tag in DROPPED_TAGS or role in DROPPED_ROLES or named or (ranked_main and bool(parts & {"comment", "comments", "reply"}))
    main = 0 if bad else 2 if ranked_main else 1 if tag == "main" or role == "main" or (tag in ("div", "section", "td") and bool(parts & MAIN_NAMES)) else 0
    return name, bad, main, tag == "header" or (tag not in INLINE and bool(parts & HEADER_NAMES) and not wide)


def parse(html: str) -> Node:
    """A forgiving tree: unclosed and stray tags are tolerated; what lies deeper than DEEPEST hangs from the deepest node."""
    root = Node("#root")
    stack, at = [root], 0
    size = len(html)
    while at < size:
        m = TAGS.search(html, at)
        end = m.start() if m else size
        if end > at:
            stack[-1].children.append(unescape(html[at:end]))
        if not m:
            break
        at = m.end()
        if m[1] is not None:
            stack[-1].children.append(m[1])
        if not m[3]:
            continue
        tag = m[3].lower()
        if m[2]:
            if tag in ("br", "p") and not any(n.tag == tag for n in stack):
                continue
            for k in range(len(stack) - 1, 0, -1):
                if stack[k].tag == tag:
                    del stack[k:]
                    break
                if stack[k].tag in ("article", "main", "td", "table") and tag in INLINE:
                    break
            continue
        if tag not in INLINE:
            # an unclosed inline element or paragraph ends where a block begins
            while len(stack) > 1 and (stack[-1].tag in INLINE and stack[-1].tag != "a" and any(n.tag == "p" for n in stack[-3:]) or stack[-1].tag == "p"):
                stack.pop()
        if tag in CLOSES:
            closing, bound = CLOSES[tag]
            for k in range(len(stack) - 1, 0, -1):
                if stack[k].tag in bound:
                    break
                if stack[k].tag in closing:
                    del stack[k:]
                    break
        name, bad, main, header = _traits(tag, m[4])
        node = Node(tag, name, bad, main, header)
        stack[-1].children.append(node)
        if tag in RAW:
            close = re.compile(rf"</{tag}\s*>", re.I).search(html, at)
            at = close.end() if close else size
        elif tag not in VOID and not (m[4].endswith("/") and tag not in INLINE) and len(stack) < DEEPEST:
            stack.append(node)
    return root


def label(node: Node) -> str:
    return f"{node.tag}.{node.name}" if node.name else node.tag


# --- skeletons and templates: nested lists [label, [children]], numbered in preorder


def skeleton(root: Node) -> tuple[list, list[tuple[int, Node]]]:
    """The folded tree, and for every page node its number in it. Raw and empty elements stay out."""
    numbered: list[tuple[int, Node]] = []
    count = 0

    def fold(nodes: list[Node]) -> list:
        """Children of all nodes that share one folded place."""
        nonlocal count
        out: list = []
        groups: list[tuple[str, list[Node]]] = []
        if len(nodes) == 1:
            for c in nodes[0].children:
                if isinstance(c, Node) and c.tag not in VOID and c.tag not in INLINE:
                    if groups and groups[-1][0] == label(c):
                        groups[-1][1].append(c)
                    else:
                        groups.append((label(c), [c]))
        else:
            merged: dict[str, list[Node]] = {}
            for n in nodes:
                for c in n.children:
                    if isinstance(c, Node) and c.tag not in VOID and c.tag not in INLINE:
                        merged.setdefault(label(c), []).append(c)
            groups = list(merged.items())
        for name, members in groups:
            count += 1
            numbered.extend((count, n) for n in members)
            out.append([name, fold(members)])
        return out

    numbered.append((0, root))
    return ["#root", fold([root])], numbered


def _matches(left: list, right: list) -> tuple[int, list[tuple[list, list]]]:
    """Simple tree matching: the size of the best match of two trees with equal roots, and its matched child pairs."""
    a, b = left[1], right[1]
    if not a or not b:
        return 1, []
    if len(a) * len(b) > ALIGNED:
        places: dict[str, list[int]] = {}
        for j, y in enumerate(b):
            places.setdefault(y[0], []).append(j)
        pairs, last = [], -1
        for x in a:
            j = next((j for j in places.get(x[0], ()) if j > last), None)
            if j is not None:
                pairs.append((x, b[j]))
                last = j
        return 1 + sum(_matches(x, y)[0] for x, y in pairs), pairs
    best = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
    weight = {}
    for i, x in enumerate(a, 1):
        for j, y in enumerate(b, 1):
            w = weight[i, j] = _matches(x, y)[0] if x[0] == y[0] else 0
            best[i][j] = max(best[i - 1][j], best[i][j - 1], best[i - 1][j - 1] + w)
    pairs, i, j = [], len(a), len(b)
    while i and j:
        w = weight[i, j]
        if w and best[i][j] == best[i - 1][j - 1] + w:
            pairs.append((a[i - 1], b[j - 1]))
            i, j = i - 1, j - 1
        elif best[i][j] == best[i - 1][j]:
            i -= 1
        else:
            j -= 1
    return 1 + best[len(a)][len(b)] if best[len(a)][len(b)] else 1, pairs[::-1]


def merge(template: list, tree: list) -> list:
    """The template widened by what the tree has beyond it: unmatched children stand behind their last matched sibling."""
    pairs = _matches(template, tree)[1]
    own = {id(y): x for x, y in pairs}
    out = list(template[1])
    after = 0
    for y in tree[1]:
        x = own.get(id(y))
        if x is None:
            out.insert(after, y)
            after += 1
        else:
            k = next(k for k, v in enumerate(out) if v is x)
            out[k] = merge(x, y)
            after = k + 1
    return [template[0], out]


def slots(template: list, tree: list) -> list[int]:
    """For every node of the tree in preorder, the preorder number of its match in the template, or -1."""
    numbers: dict[int, int] = {}

    def number(node: list, n: int = 0) -> int:
        numbers[id(node)] = n
        for c in node[1]:
            n = number(c, n + 1)
        return n

    number(template)
    out: list[int] = []

    def walk(x: list | None, y: list) -> None:
        out.append(numbers[id(x)] if x is not None else -1)
        own = {id(c): t for t, c in _matches(x, y)[1]} if x is not None else {}
        for c in y[1]:
            walk(own.get(id(c)), c)

    walk(template, tree)
    return out


# --- blocks of text


def blocks(root: Node) -> list[tuple[Node, str, tuple]]:
    """Text blocks in page order with the block element that holds them and the elements above it, outermost first."""
    out: list[tuple[Node, str, tuple]] = []
    held: list[str] = []

    def flush(node: Node, path: tuple) -> None:
        text = " ".join("".join(held).split())
        held.clear()
        if text:
            out.append((node, text, path))

    def walk(node: Node, path: tuple) -> None:
        here = (*path, node)
        for c in node.children:
            if isinstance(c, str):
                held.append(c)
            elif c.tag == "br" or c.tag in ("img", "wbr") or c.tag in VOID:
                held.append(" " if c.tag in ("br", "hr") else "")
            elif c.tag in INLINE and not c.dropped:
                inline(c, node, here)
            else:
                flush(node, here)
                walk(c, here)
                flush(c, (*here, c))
        if node.tag not in INLINE:
            flush(node, here)

    def inline(node: Node, block: Node, path: tuple) -> None:
        for c in node.children:
            if isinstance(c, str):
                held.append(c)
            elif c.tag in VOID:
                held.append(" " if c.tag in ("br", "hr") else "")
            elif c.tag in INLINE and not c.dropped:
                inline(c, block, path)
            else:
                flush(block, path)
                walk(c, path)
                flush(c, (*path, c))

    walk(root, ())
    return out


def main_text(root: Node, constant=frozenset(), slot_of: dict[int, int] | None = None) -> str:
    """Blocks of the main region that are neither wrapper nor furniture, joined by one space."""
    kept = []
    for node, text, path in blocks(root):
        if any(n.dropped for n in path):
            continue
        rank = max((n.main for n in path), default=0)
        if any(n.header for n in path) and rank < 2:
            continue
        fixed = bool(constant) and slot_of is not None and (slot_of.get(id(node), -1), block_hash(text)) in constant
        linked = sum(len(c) for c in _link_text(node)) if rank == 0 else 0
        kept.append((rank, text, fixed, linked))
    top = max((r for r, *_ in kept), default=0)
    region = [k for k in kept if k[0] == top]
    if top == 0:
        region = [k for k in region if k[3] * 2 <= len(k[1])] or region
    fixed = sum(len(t) for _, t, f, _ in region if f)
    if fixed and (top == 0 or fixed <= OWN_SHARE * sum(len(t) for _, t, *_ in region)):
        region = [k for k in region if not k[2]] or region  # constants never empty a page
    return " ".join(t for _, t, *_ in region)


def _link_text(node: Node, inside: bool = False) -> list[str]:
    out: list[str] = []
    for c in node.children:
        if isinstance(c, str):
            if inside:
                out.append(c.strip())
        elif c.tag in INLINE:
            out += _link_text(c, inside or c.tag == "a")
    return out


def block_hash(text: str) -> int:
    return xxhash.xxh64_intdigest(text.encode("utf-8", "surrogatepass")) - (1 << 63)


def host_of(url) -> F.Column:
    """Host of a url column in lower case; empty where there is none, and such pages share no template."""
    return F.lower(F.coalesce(F.regexp_extract(url, r"^[a-zA-Z][a-zA-Z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]+)", 1), F.lit("")))


def _survey(batches):
    for batch in batches:
        hosts, pages = batch.column(0).to_pylist(), batch.column(1).to_pylist()
        for a in range(0, len(pages), 256):
            rows = []
            for host, html in zip(hosts[a : a + 256], pages[a : a + 256], strict=True):
                root = parse(html)
                tree, numbered = skeleton(root)
                place = {id(n): k for k, n in numbered}
                seen = sorted({(place.get(id(n), -1), block_hash(t)) for n, t, _ in blocks(root)})
                rows.append((host, json.dumps(tree, separators=(",", ":")), [k for k, _ in seen], [h for _, h in seen], xxhash.xxh64_intdigest(html.encode("utf-8", "surrogatepass")) - (1 << 63)))
            yield pa.RecordBatch.from_pydict(dict(zip(SURVEY.names, map(list, zip(*rows, strict=True)), strict=True)), schema=SURVEY)


SURVEY = pa.schema([("host", pa.string()), ("tree", pa.string()), ("node", pa.list_(pa.int32())), ("hash", pa.list_(pa.int64())), ("page", pa.int64())])


def _merge_group(group: pd.DataFrame) -> pd.DataFrame:
    template = ["#root", []]
    for tree in sorted(group["tree"], key=lambda t: (-len(t), t)):
        template = merge(template, json.loads(tree))
    return pd.DataFrame({"host": [group["host"].iloc[0]], "tree": [json.dumps(template, separators=(",", ":"))]})


@lru_cache(maxsize=4096)
def _slots_of(template: str, tree: str) -> tuple[int, ...]:
    return tuple(slots(json.loads(template), json.loads(tree)))


def _placed(batches):
    for batch in batches:
        columns = [batch.column(k).to_pylist() for k in range(4)]
        out: tuple[list, list, list] = ([], [], [])
        for host, tree, nodes_hashes, template in zip(columns[0], columns[1], columns[2], columns[3], strict=True):
            at = _slots_of(template, tree)
            found = {(at[k] if k >= 0 else -1, h) for k, h in ((x["node"], x["hash"]) for x in nodes_hashes)}
            for slot, h in found:
                for column, value in zip(out, (host, slot, h), strict=True):
                    column.append(value)
        yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.string()), pa.array(out[1], pa.int32()), pa.array(out[2], pa.int64())], names=["host", "slot", "hash"])


def induce(pages: DataFrame) -> tuple[DataFrame, list[str]]:
    """One row per host with at least LEAST_PAGES different pages: host, template and its constant (slot, text hash) pairs.

    Every different page counts once, so copies of one article do not make its blocks constant. A host's distinct skeletons are merged in SALTS parts before they meet, so a host with a third of all pages
    is no single group; its constants are counts with partial sums. Returns also the scratch paths.
    """
    surveyed = pages.where("host <> ''").select("host", "html").mapInArrow(_survey, "host string, tree string, node array<int>, hash array<long>, page long")
    survey, first = cut(surveyed.dropDuplicates(["host", "page"]), "page-survey")
    sizes = survey.groupBy("host").agg(F.count("*").alias("pages")).where(F.col("pages") >= LEAST_PAGES)
    trees = survey.groupBy("host", "tree").agg(F.count("*").alias("n")).join(sizes, "host", "left_semi")
    partial = trees.withColumn("salt", F.pmod(F.xxhash64("tree"), F.lit(SALTS))).groupBy("host", "salt").applyInPandas(_merge_group, "host string, tree string")
    templates, second = cut(partial.groupBy("host").applyInPandas(_merge_group, "host string, tree string").withColumnRenamed("tree", "template"), "page-templates")
    placed = survey.select("host", "tree", F.arrays_zip("node", "hash").alias("x")).join(_small(templates), "host").mapInArrow(_placed, "host string, slot int, hash long")
    constant = placed.groupBy("host", "slot", "hash").agg(F.count("*").alias("n")).join(sizes, "host").where(F.col("n") >= CONSTANT_SHARE * F.col("pages"))
    constant = constant.groupBy("host").agg(F.collect_list(F.struct("slot", "hash")).alias("constant"))
    wrappers, third = cut(templates.join(constant, "host"), "page-wrappers")
    return wrappers, [first, second, third]


def _small(df: DataFrame) -> DataFrame:
    """Broadcast a written table whose measured size allows it; otherwise leave the join to Spark."""
    size = df.agg(F.coalesce(F.sum(F.length(F.to_json(F.struct(*df.columns)))), F.lit(0))).first()[0]
    return F.broadcast(df) if size <= BROADCAST_BYTES else df


def extract_pages(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars of every page. Null or empty html gives empty text; a null url has no host and is taken alone."""
    ship(pages.sparkSession)
    pages = pages.select("page_id", "url", F.coalesce("html", F.lit("")).alias("html"), host_of(F.col("url")).alias("host"))
    wrappers, paths = induce(pages)

    def run(batches):
        cache: dict[str, frozenset] = {}
        for batch in batches:
            htmls, hosts, templates, constants = (batch.column(k) for k in (2, 3, 4, 5))
            texts = []
            for k, html in enumerate(htmls.to_pylist()):
                root, template = parse(html), templates[k].as_py()
                if template is None:
                    texts.append(main_text(root))
                    continue
                host = hosts[k].as_py()
                if host not in cache:
                    if len(cache) > 200:
                        cache.clear()
                    cache[host] = frozenset((x["slot"], x["hash"]) for x in constants[k].as_py())
                tree, numbered = skeleton(root)
                at = _slots_of(template, json.dumps(tree, separators=(",", ":")))
                texts.append(main_text(root, cache[host], {id(n): at[j] for j, n in numbered}))
            text = pa.array(texts, pa.string())
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), text, pc.utf8_length(text).cast(pa.int64())], names=["page_id", "url", "text", "n_chars"])

    joined = pages.join(_small(wrappers), "host", "left").select("page_id", "url", "html", "host", "template", "constant")
    for path in paths[:2]:
        drop_path(pages.sparkSession, path)
    kind = dict(pages.dtypes)["page_id"]
    return joined.mapInArrow(run, f"page_id {kind}, url string, text string, n_chars long")


def op1_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract_pages(table(spark, sf_dir, "pages"))
