"""Main text of web pages by wrapper induction over the pages of a host.

Pages of one host are dealt into groups of about ``GROUP`` different pages by a hash of their html
(copies are dropped before dealing; a hot host only has more groups). Hosts with a single page are
pooled with others whose pages use the same elements. Within a group the DOM trees are aligned one
after another with a growing template by simple tree matching: the mapping of two trees with equal
roots and ordered children that matches most nodes. A template node whose text is the same on all
pages is constant, one whose text varies is a slot. The groups of a host are added up, and the host's
template decides:

* a node that is constant on at least half of the host's different pages, two or more (inside an article
  three or more), is template: its own text goes. Text that a page has twice at one place of the tree is
  a list, no template;
* a slot named as furniture (navigation, header, footer, sidebar, form, notice, advert, comments, by element
  or class) goes, unless it holds half of the host's varying text or more: then it is content;
* a slot outside articles whose text is mostly links is a menu;
* where article and main elements hold half of the varying text, all outside them goes; otherwise they
  are teasers, and all slots are content.

A page of which half the article or more would go as constant is a near copy of another, and only
loses constant text outside its article.

Defined results: null html gives an empty text; text outside any element counts as a block;
unclosed and stray tags are tolerated; repeated pages are extracted one for one; a null url is a
host of its own; a host without template is read by names and elements alone; an empty table gives an
empty result; extra columns are ignored.
"""

from __future__ import annotations

import html as entities
import re
import zlib
from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from blockinv.llm import common

GROUP = 64
#: fixed values: element names of the HTML standard
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript template iframe".split())
INLINE = frozenset("a abbr b bdi bdo big cite code data del dfn em font i ins kbd label mark nobr q rp rt ruby s samp small span strike strong sub sup time tt u var wbr br img".split())
FURNITURE = frozenset("nav header footer aside form script style noscript template iframe select option button input textarea head title svg canvas object menu dialog figcaption".split())
MARKED = re.compile(
    r"(?:^|[\s_-])(?:ad|ads|advert\w*|adsense|sponsor\w*|promo\w*|banner|nav\w*|menu\w*|breadcrumb\w*|sidebar|masthead|comment\w*|disqus|replies|"
    r"cookie\w*|consent|gdpr|popup|modal|newsletter|subscribe|signup|share|sharing|social|related|recommend\w*|pagination|pager|widget|login|toolbar)(?:$|[\s_-])"
    r"|(?:^|\s)(?:(?:site|page|global|main|top|bottom)[_-])?(?:header|footer|aside|side|notice\w*|alert|legal|copyright|disclaimer|search|skip|tags|respond|responses|reply|discussion)(?:$|\s)",
    re.I,
)
CLOSES = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
SCOPE = frozenset("ul ol dl table tbody thead tfoot select article section main body html div nav footer aside header form blockquote".split())
TAG = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*>|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)(?:>|\Z)", re.S)
NAMES = re.compile(r"\b(?:class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))", re.I)
HIDDEN = re.compile(r"(?:^|\s)hidden(?=[\s=/]|$)|display\s*:\s*none|aria-hidden\s*=\s*[\"']?true", re.I)


class Node:
    __slots__ = ("tag", "key", "marked", "children", "parent", "linked")

    def __init__(self, tag: str, key: str, marked: bool, parent: Node | None):
        self.tag, self.key, self.marked, self.parent = tag, key, marked, parent
        self.children: list[Node | str] = []
        self.linked = 0  # characters of its own text that lie in links


def parse(page: str) -> Node:
    """DOM of a page; strings among the children are decoded text. Inline elements are folded into their parent unless marked."""
    top = at = Node("#root", "#root", False, None)
    pos, raw, link = 0, None, False
    for m in TAG.finditer(page):
        if raw:
            if not (m[1] and m[2].lower() == raw):
                continue
            raw, pos = None, m.end()
            continue
        if m.start() < pos:
            continue
        if m.start() > pos:
            at.children.append(entities.unescape(page[pos : m.start()]))
            if link:
                at.linked += len(at.children[-1].strip())
        pos = m.end()
        if m[2] is None:
            if m[0].startswith("<![CDATA["):
                at.children.append(m[0][9:].removesuffix("]]>"))
            continue
        tag = m[2].lower()
        if tag == "a" or tag not in INLINE:
            link = tag == "a" and not m[1]
        if m[1]:
            node = at
            if tag in INLINE:  # folded; but a marked inline element was opened as a node
                if node.tag == tag and node.parent:
                    at = node.parent
                continue
            while node.parent and node.tag != tag:
                node = node.parent
            if node.parent:
                at = node.parent
            elif tag == "p":
                at.children.append(Node("p", "p", False, at))
            continue
        names = " ".join(x or y or z for x, y, z in NAMES.findall(m[3])) if m[3] else ""
        marked = bool(names and MARKED.search(names)) or bool(m[3] and HIDDEN.search(m[3]))
        if tag in INLINE:
            if tag == "br":
                at.children.append(" ")
            elif marked:
                at = _open(at, tag, names, True)
            continue
        node = at
        while node.parent and node.tag in INLINE:
            node = node.parent
        if tag not in RAW and tag not in VOID:
            stop = node
            while stop.parent and stop.tag not in SCOPE and stop.tag != "p":
                stop = stop.parent
            if stop.tag == "p":
                node = stop.parent
        if tag in CLOSES:
            stop = node
            while stop.parent and stop.tag not in SCOPE and stop.tag not in CLOSES[tag]:
                stop = stop.parent
            while stop.parent and stop.tag in CLOSES[tag]:
                node = stop = stop.parent
        at = node
        if tag in VOID:
            continue
        if tag in RAW:
            raw = tag if not m[3].endswith("/") else None
            continue
        at = _open(at, tag, names, marked)
        if m[3].endswith("/") and tag in ("svg", "path", "circle"):
            at = at.parent
    if pos < len(page) and not raw:
        at.children.append(entities.unescape(page[pos:]))
    return top


def _open(at: Node, tag: str, names: str, marked: bool) -> Node:
    node = Node(tag, f"{tag}.{names.split()[0]}" if names.split() else tag, marked, at)
    at.children.append(node)
    return node


def own_text(node: Node) -> str:
    return " ".join("".join(c for c in node.children if isinstance(c, str)).split())


class Slot:
    """A node of the template: how many pages have it, its text while that is constant, and the characters
    of its own text on all pages, with those in links."""

    __slots__ = ("key", "tag", "marked", "pages", "text", "chars", "linked", "children")

    def __init__(self, node: Node):
        self.key, self.tag, self.marked, self.pages, self.text = node.key, node.tag, node.marked, 1, own_text(node)
        self.chars, self.linked = len(self.text), node.linked
        self.children = [Slot(c) for c in node.children if isinstance(c, Node)]


def matching(slots: list[Slot], nodes: list[Node], memo: dict) -> tuple[int, list[tuple[int, int]]]:
    """Size and pairs of the best order-keeping match of two child lists (simple tree matching)."""
    n, m = len(slots), len(nodes)
    size = [[0] * (m + 1) for _ in range(n + 1)]
    for i in range(n):
        row, up, slot = size[i + 1], size[i], slots[i]
        for j in range(m):
            best = row[j] if row[j] > up[j + 1] else up[j + 1]
            if slot.key == nodes[j].key:
                with_pair = up[j] + tree_match(slot, nodes[j], memo)
                if with_pair > best:
                    best = with_pair
            row[j + 1] = best
    pairs, i, j = [], n, m
    while i and j:
        if size[i][j] == size[i - 1][j]:
            i -= 1
        elif size[i][j] == size[i][j - 1]:
            j -= 1
        else:
            i, j = i - 1, j - 1
            pairs.append((i, j))
    return size[n][m], pairs[::-1]


def tree_match(slot: Slot, node: Node, memo: dict) -> int:
    at = (id(slot), id(node))
    if at not in memo:
        kids = [c for c in node.children if isinstance(c, Node)]
        memo[at] = 1 + (matching(slot.children, kids, memo)[0] if slot.children and kids else 0)
    return memo[at]


def align(slot: Slot, node: Node, memo: dict) -> None:
    """Merge a page's node into the template slot that it matches."""
    text = own_text(node)
    slot.pages += 1
    slot.chars += len(text)
    slot.linked += node.linked
    if slot.text is not None and slot.text != text:
        slot.text = None
    kids = [c for c in node.children if isinstance(c, Node)]
    pairs = matching(slot.children, kids, memo)[1] if slot.children and kids else []
    met = dict((j, i) for i, j in pairs)
    merged, done = [], 0
    for j, kid in enumerate(kids):
        if j in met:
            merged += slot.children[done : met[j]]
            done = met[j] + 1
            align(slot.children[met[j]], kid, memo)
            merged.append(slot.children[met[j]])
        else:
            merged.append(Slot(kid))
    slot.children = merged + slot.children[done:]


def text_key(path: str, text: str = "") -> int:
    return zlib.crc32(f"{path}\n{text}".encode("utf-8", "replace"))


def furniture(tag: str, marked: bool, inside: bool) -> bool:
    """True if element or class name it as no part of an article."""
    return marked or tag in FURNITURE and not (inside and tag in ("header", "figcaption"))


def induce(pages: Iterator[str]) -> list[tuple[str, int, int, int, int]]:
    """What the aligned template of some pages says, as (kind, key, pages, characters, of these in links or articles):

    constant, inner: nodes with the same text on all pages that have them, by path and text, outside and inside articles; slot: varying text
    outside articles by path; named: varying text in furniture by path; total: all varying text that is no
    furniture, with the part in articles.
    """
    template = None
    for page in pages:
        tree = parse(page)
        if template is None:
            template = Slot(tree)
        else:
            align(template, tree, {})
    out: dict[tuple[str, int], list[int]] = defaultdict(lambda: [0, 0, 0])

    def add(kind: str, key: int, pages: int, chars: int, part: int) -> None:
        for k, v in enumerate((pages, chars, part)):
            out[kind, key][k] += v

    def walk(slot: Slot, path: str, inside: bool, named: bool) -> tuple[int, int]:
        """Varying characters below the slot and in it, with those in links."""
        path = f"{path}/{slot.key}"
        inside = inside or slot.tag in ("article", "main")
        own = furniture(slot.tag, slot.marked, inside)
        chars = linked = 0
        if slot.text:
            add("inner" if inside else "constant", text_key(path, slot.text), slot.pages, 0, 1)
        elif slot.text is None:
            chars, linked = slot.chars, slot.linked
            add("total", 0, 0, chars, chars if inside and not (named or own) else 0)
        for c in slot.children:
            below = walk(c, path, inside, named or own)
            chars, linked = chars + below[0], linked + below[1]
        if own and not named:
            add("named", text_key(path), slot.pages, chars, linked)
        elif not inside and chars:
            add("slot", text_key(path), slot.pages, chars, linked)
        return chars, linked

    add("total", 0, 0, 0, 0)  # every group counts its pages
    if template:
        walk(template, "", False, False)
    return [(kind, key, *v) for (kind, key), v in out.items() if kind not in ("constant", "inner") or v[2] == 1]


@dataclass(frozen=True)
class Template:
    """A host's decisions: constant nodes by path and text, furniture that is content, menus, both by path,
    and whether articles hold the content."""

    fixed: frozenset[int] = frozenset()
    content: frozenset[int] = frozenset()
    menus: frozenset[int] = frozenset()
    articles: bool = True


def blocks(page: str, template: Template = Template(), within: bool = True) -> list[str]:
    """Blocks of the main text in page order; ``within``: constant text goes inside an article too."""
    tree = parse(page)
    found: list[tuple[bool, str]] = []
    lost = [0, 0]  # characters of article text dropped as constant, and kept

    def walk(node: Node, path: str, inside: bool) -> None:
        path = f"{path}/{node.key}"
        inside = inside or node.tag in ("article", "main")
        if furniture(node.tag, node.marked, inside) and not (template.content and text_key(path) in template.content):
            return
        if template.menus and not inside and text_key(path) in template.menus:
            return
        fixed = False
        if template.fixed and (text := own_text(node)):
            fixed = text_key(path, text) in template.fixed
            if inside:
                lost[not fixed] += len(text)
                fixed = fixed and within
        run: list[str] = []

        def flush() -> None:
            text = " ".join("".join(run).split())
            run.clear()
            if text:
                found.append((inside, text))

        for c in node.children:
            if isinstance(c, str):
                run.append(" " if fixed else c)
            elif c.tag in INLINE:
                pass  # only marked inline elements are nodes
            elif c.tag in ("td", "th") and node.tag == "tr":
                at = len(found)
                walk(c, path, inside)
                run.extend(" " + t for _, t in found[at:])
                del found[at:]
            else:
                flush()
                walk(c, path, inside)
        flush()

    walk(tree, "", False)
    if within and lost[0] >= max(1, lost[1]):
        return blocks(page, template, False)
    if template.articles and any(i for i, _ in found):
        return [t for i, t in found if i]
    return [t for _, t in found]


def host(url: Column) -> Column:
    return F.coalesce(F.lower(F.regexp_extract(url, r"^(?:[a-zA-Z][\w+.-]*:)?//([^/?#]*)", 1)), F.lit(""))


def structure(html: Column) -> Column:
    """Name for pages that use the same elements."""
    return F.concat(F.lit("elements "), F.xxhash64(F.array_sort(F.array_distinct(F.regexp_extract_all(F.lower(html), F.lit("<([a-z][a-z0-9]*)"), F.lit(1))))).cast("string"))


NODES = "host string, kind string, key long, n long, chars long, part long, of long"


def hosts(pages: DataFrame) -> DataFrame:
    """(name, size): different pages of each host; read back from files, so that its size is known."""
    size = pages.select("host", F.xxhash64("html").alias("h")).distinct().groupBy("host").agg(F.count("*").alias("size"))
    return common.stash(pages.sparkSession, size, "host-sizes")


def named(pages: DataFrame, size: DataFrame) -> DataFrame:
    """``pages`` by the group whose template they use: their host, or of hosts with a single page, their structure."""
    return pages.join(size, "host").withColumn("host", F.when(F.col("size") > 1, F.concat(F.lit("host "), "host")).otherwise(structure(F.col("html"))))


def templates(pages: DataFrame, group: int = GROUP) -> DataFrame:
    """(host, fixed, content, menus, articles): the decisions of ``Template`` for each group of pages."""

    def run(table: pa.Table) -> pa.Table:
        kept = {h: None for h in table.column("html").to_pylist()}  # different pages
        rows = induce(iter(kept))
        cols = list(zip(*rows)) if rows else [[]] * 5
        name = table.column("host")[0].as_py()
        kinds = [pa.string(), *[pa.int64()] * 4]
        return pa.table([pa.array([name] * len(rows), pa.string()), *(pa.array(list(c), k) for c, k in zip(cols, kinds)), pa.array([len(kept)] * len(rows), pa.int64())], ["host", "kind", "key", "n", "chars", "part", "of"])

    spark = pages.sparkSession

    def once(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        met: set[int] = set()
        for batch in batches:
            new = []
            for x in zip(batch.column("host").to_pylist(), batch.column("html").to_pylist()):
                new.append(hash(x) not in met)
                met.add(hash(x))
            yield batch.filter(pa.array(new, pa.bool_()))

    several = pages.mapInArrow(once, pages.schema)
    size = several.select("host", F.xxhash64("html").alias("h")).distinct().groupBy("host").agg(F.count("*").alias("many"))
    size = common.stash(spark, size, "group-sizes")
    dealt = several.join(size, "host").withColumn("part", F.pmod(F.xxhash64("html"), F.ceil(F.col("many") / group)))
    # copies from different tasks meet by their hash first, so that a group holds different pages only
    nodes = dealt.groupBy("host", "part").applyInArrow(run, NODES)
    # a page that is the only different one of its group says nothing about what varies
    told = nodes.where("of > 1").groupBy("host", "kind", "key").agg(F.sum("n").alias("n"), F.sum("of").alias("of"), F.sum("chars").alias("chars"), F.sum("part").alias("part"))
    told = common.stash(spark, told, "template-nodes")
    total = told.where("kind = 'total'").select("host", F.col("chars").alias("total"), F.col("of").alias("pages"), (F.col("part") * 2 >= F.col("chars")).alias("articles"))
    constant = told.where("kind = 'constant' and n >= 2 or kind = 'inner' and n >= 3").join(total, "host")
    fixed = constant.where("n * 2 >= pages").select("host", F.lit("fixed").alias("what"), "key")
    ruled = told.where("kind in ('named', 'slot')").join(total, "host")
    content = ruled.where("kind = 'named' and chars * 2 >= total and chars > 0").select("host", F.lit("content").alias("what"), "key")
    menus = ruled.where("kind = 'slot' and part * 2 > chars and chars * 2 < total").select("host", F.lit("menus").alias("what"), "key")
    keys = fixed.unionByName(content).unionByName(menus).groupBy("host").agg(*(F.collect_set(F.when(F.col("what") == w, F.col("key"))).alias(w) for w in ("fixed", "content", "menus")))
    return common.stash(spark, keys.join(total.select("host", "articles"), "host", "full"), "templates")


def extract(pages: DataFrame) -> DataFrame:
    """(page_id, url, text, n_chars) per row of ``pages``."""
    rows = pages.select(F.col("page_id").cast("long"), F.col("url").cast("string"), F.coalesce(F.col("html").cast("string"), F.lit("")).alias("html"))
    rows = named(rows.withColumn("host", host(F.col("url"))), hosts(rows.select(host(F.col("url")).alias("host"), "html")))
    wrapped = rows.join(templates(rows.select("host", "html")), "host", "left").select("page_id", "url", "html", "fixed", "content", "menus", "articles")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cols = [batch.column(c).to_pylist() for c in ("html", "fixed", "content", "menus", "articles")]
            texts = ["\n".join(blocks(h, Template(frozenset(f or ()), frozenset(c or ()), frozenset(m or ()), a is not False))) for h, f, c, m, a in zip(*cols)]
            yield pa.RecordBatch.from_arrays([batch.column("page_id"), batch.column("url"), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], ["page_id", "url", "text", "n_chars"])

    return wrapped.mapInArrow(run, "page_id long, url string, text string, n_chars long")


def op5_wrapper_induction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(common.table(spark, sf_dir, "pages"))


ORACLE_SQL: dict[str, str] = {}
