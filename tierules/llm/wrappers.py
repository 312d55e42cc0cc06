"""HTML extraction by wrapper induction: pages of a host are aligned, constant nodes are its template.

A page becomes a tree of elements; runs of like siblings (paragraphs, list items) count as one repeated node, so
trees stay small. Each distinct tree of a host is aligned with the host's most frequent one by simple tree matching
(the largest order-keeping match of equal-tag nodes; very wide nodes pair like children in order). A node is a slot
that holds a list of text blocks. A block is constant if the same text stands in the same slot on four fifths of the
host's different pages that have the slot, on five of them and a quarter of the host's at least; so one odd page
changes nothing. Constant blocks are template where they make up half of their slot's letters on the page; a constant
line among varying paragraphs is content like these. Pages whose blocks are all equal count once: copies are not a
template.

The article is the subtree named so by the markup; on pages without one it is all that template and element rules
leave. If more than half of a named article's letters were template, the host repeats articles: it is kept whole.
Likewise a page of which nothing else would be left.

Per page one digest a block is shuffled, never the page, and counts combine by host, slot and digest before they
meet. Pages are read twice and not shuffled while the templates fit the broadcast bound; beyond it templates are
joined by host and tree.

Navigation, headers, footers, sidebars, notices, adverts, forms, scripts, styles and reader comments are never
content, by element, role, or a class or id that says nothing else (`cookie-notice`, `ad`, `reader-comments`, but not
`share-price`), inside or outside of the article; a header inside the article stays.

Defined results: null or empty html gives an empty text. Pages without host share the host "". Repeated rows give
repeated results. Unclosed elements end where their parent or the next block ends; an unclosed comment hides what
follows, as in browsers. Elements more than MAX_DEPTH deep are read as parts of the element above. Texts are
never cut; time and memory are in proportion to the page.
"""

from __future__ import annotations

import bisect
import html as entities
import json
import re
from collections import Counter, defaultdict
from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import lru_cache

import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tierules.llm.common import Tables, arrow_rows

LEAST_PAGES = 5
#: of the host's different pages, so that copies of one article beside many others are not template
LEAST_SHARE = 0.25
#: of the pages that have the slot
CONSTANT = 0.8
BROADCAST_BYTES = 32 << 20
MAX_DEPTH = 200
#: steps of the table of matched children, a node and in all; beyond them like children pair in order
NODE_CELLS, ALL_CELLS = 1 << 16, 1 << 19
BATCH_ROWS = 1000

# HTML element classes.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript template svg iframe object select xmp".split())
BLOCKS = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol optgroup option p pre section summary table tbody td tfoot th thead tr ul".split()
)
CLOSES_P = BLOCKS - frozenset("td th tr tbody thead tfoot caption option optgroup legend html body".split())
SIBLING_END = {"li": "li", "dt": "dt dd", "dd": "dt dd", "tr": "tr td th", "td": "td th", "th": "td th", "option": "option", "p": "p"}
SCOPE = {"li": "ul ol menu", "dt": "dl", "dd": "dl", "tr": "table tbody thead tfoot", "td": "tr", "th": "tr", "option": "select datalist"}
NEVER = frozenset("head script style noscript template nav footer aside form button select textarea input iframe svg object dialog menu title".split())
BAD_WORDS = frozenset(
    "ad ads advert adverts advertisement advertising banner sponsor sponsored promo cookie cookies consent gdpr notice notices alert popup modal overlay newsletter subscribe signup sidebar menu nav navbar navigation breadcrumb breadcrumbs footer header masthead topbar toolbar comment comments disqus replies reply respond share sharing social related recommended recommendations widget login search pagination pager".split()
)
#: words that say nothing about what a part holds
PLAIN_WORDS = frozenset("area bar block bottom box btn button buttons col column container global group inner item items js left link links list main outer page panel post reader right row section site slot space sticky sub the top unit user users wrap wrapper".split())

# Quotes count only behind an equals sign; a tag ends at the first > outside of them.
TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<(/?)([a-zA-Z][a-zA-Z0-9:-]*+)((?:[^<>=]++|=\s*+(?:\"[^\"]*\"|'[^']*')|=)*+)>|<(?:[!?]|/(?![a-zA-Z]))[^>]*(?:>|\Z)", re.S)
ATTRIBUTE = re.compile(r"(?<![^\s\"'/])(class|id|role)\s*+=\s*+(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
SPACE = re.compile(r"\s+")


@dataclass(slots=True)
class Node:
    tag: str
    words: frozenset[str]
    children: list[Node] = field(default_factory=list)
    blocks: list[int] = field(default_factory=list)  # positions of the text blocks that lie directly in it
    bad: bool = False  # it or what it lies in
    article: bool = False  # likewise
    block: Node | None = None  # the nearest block element, itself included


@dataclass(slots=True)
class Page:
    root: Node
    texts: list[str]
    bad: list[bool]
    article: list[bool]


@lru_cache(4096)
def _attributes(source: str) -> tuple[frozenset[str], bool, str]:
    """Words of class and id; whether one of them, or the role, names a part that is never content; the role."""
    found: set[str] = set()
    role, bad = "", False
    for m in ATTRIBUTE.finditer(source):
        value = (m[2] or m[3] or m[4] or "").lower()
        if m[1].lower() == "role":
            role = value.strip()
            bad |= role in ("navigation", "banner", "complementary", "contentinfo", "search", "dialog", "alert", "form")
            found.update(re.findall(r"[a-z]+", value))
            continue
        for token in value.split():
            parts = set(re.findall(r"[a-z]+", token))
            found |= parts
            bad |= bool(parts & BAD_WORDS) and parts <= BAD_WORDS | PLAIN_WORDS
    return frozenset(found), bad, role


def parse(source: str) -> Page:
    """The element tree of a page and its text blocks in page order."""
    root = Node("#root", frozenset())
    root.block = root
    stack = [root]
    opened: Counter[str] = Counter()
    hidden: Counter[str] = Counter()  # elements too deep for the stack
    page = Page(root, [], [], [])
    held: list[str] = []

    def flush() -> None:
        if held:
            text = SPACE.sub(" ", entities.unescape("".join(held))).strip()
            held.clear()
            if text:
                owner = stack[-1].block
                owner.blocks.append(len(page.texts))
                page.texts.append(text)
                page.bad.append(owner.bad)
                page.article.append(owner.article)

    def close_to(depth: int) -> None:
        for n in stack[depth:]:
            opened[n.tag] -= 1
        del stack[depth:]

    def hold(text: str) -> None:
        # an inline part that is never content leaves its block whole
        if stack[-1].bad == stack[-1].block.bad:
            held.append(text)

    def end(name: str) -> None:
        if name in BLOCKS:
            flush()
        elif name == "br":
            hold(" ")
        if hidden[name]:
            hidden[name] -= 1
        elif opened[name]:
            depth = next(d for d in range(len(stack) - 1, 0, -1) if stack[d].tag == name)
            if name not in BLOCKS and any(n.tag in BLOCKS for n in stack[depth + 1 :]):
                # an inline element that ends inside of a block it doesn't hold
                opened[name] -= 1
                del stack[depth]
            else:
                close_to(depth)

    at, length = 0, len(source)
    while at < length:
        m = TOKEN.search(source, at)
        if m is None:
            hold(source[at:])
            break
        if m.start() > at:
            hold(source[at : m.start()])
        at = m.end()
        if m[2] is None:
            continue
        name = m[2].lower()
        if m[1]:
            end(name)
            continue
        if name in BLOCKS:
            flush()
            if (name in CLOSES_P or name == "p") and opened["p"]:
                for depth in range(len(stack) - 1, 0, -1):
                    if stack[depth].tag == "p":
                        close_to(depth)
                        break
                    if stack[depth].tag in ("td", "th", "li", "div", "article", "section", "blockquote"):
                        break
            if name in SIBLING_END and name != "p":
                ends, scope = SIBLING_END[name].split(), SCOPE[name].split()
                for depth in range(len(stack) - 1, 0, -1):
                    if stack[depth].tag in ends:
                        close_to(depth)
                        break
                    if stack[depth].tag in scope:
                        break
        elif name == "br":
            hold(" ")
            continue
        if name in VOID:
            continue
        words, bad_name, role = _attributes(m[3]) if "=" in m[3] else (frozenset(), False, "")
        above = stack[-1]
        named = name in ("article", "main") or role == "main" and name in ("div", "section")
        never = name in NEVER or bad_name or name == "header" and not above.article
        if name in ("html", "body", "article", "main") or name == "header" and above.article:
            never = False
        if m[3].rstrip().endswith("/"):
            continue
        if name in RAW:
            closing = re.compile(rf"</{name}\s*>", re.I).search(source, at)
            at = closing.end() if closing else length
            continue
        if len(stack) > MAX_DEPTH and (above.bad or not never or len(stack) > MAX_DEPTH + 1):
            hidden[name] += 1
            continue
        node = Node(name, words, bad=above.bad or never, article=above.article or named, block=above.block)
        if name in BLOCKS:
            node.block = node
        if name in BLOCKS or never:
            above.block.children.append(node)
        stack.append(node)
        opened[name] += 1
    flush()
    return page


Tree = tuple  # (key, number of text slots directly inside as 0/1/2, children)


def key_of(n: Node) -> str:
    return n.tag if not n.words else n.tag + "." + ".".join(sorted(n.words))


def collapse(n: Node) -> tuple[Tree, list[tuple[Node, ...]]]:
    """The tree below n with runs of like siblings as one node; and the nodes behind each tree node, in preorder."""
    return _collapse([n], key_of(n))


def _collapse(nodes: list[Node], key: str) -> tuple[Tree, list[tuple[Node, ...]]]:
    order = [tuple(nodes)]
    runs: list[tuple[str, list[Node]]] = []
    places: dict[tuple, list[int]] = defaultdict(list)
    for n in nodes:
        at = 0
        for c in n.children:
            k = key_of(c)
            # like siblings have equal kinds of children; those of several parents fall together in order
            like = places[k, frozenset(map(key_of, c.children))]
            found = bisect.bisect_left(like, at)
            if found == len(like):
                like.append(len(runs))
                runs.append((k, []))
            at = like[found]
            runs[at][1].append(c)
    children = []
    for k, group in runs:
        tree, below = _collapse(group, k)
        children.append(tree)
        order += below
    slots = sum(len(n.blocks) for n in nodes)
    return (key, min(slots, 2), tuple(children)), order


def _flat(t: Tree) -> tuple[list[str], list[list[int]]]:
    """Keys and child positions in preorder."""
    keys: list[str] = []
    kids: list[list[int]] = []
    todo = [(t, -1)]
    while todo:
        x, above = todo.pop()
        if above >= 0:
            kids[above].append(len(keys))
        todo += [(c, len(keys)) for c in reversed(x[2])]
        keys.append(x[0])
        kids.append([])
    return keys, kids


def tree_size(t: Tree) -> int:
    return len(_flat(t)[0])


def tree_match(a: Tree, b: Tree) -> dict[int, int]:
    """Simple tree matching: preorder positions of b by preorder positions of a in the largest match of their nodes."""
    keys_a, kids_a = _flat(a)
    keys_b, kids_b = _flat(b)
    sizes: dict[tuple[int, int], int] = {}
    chosen: dict[tuple[int, int], list[tuple[int, int]]] = {}
    spent = 0

    def in_order(px: list[int], py: list[int]) -> list[tuple[int, int]]:
        places = defaultdict(list)
        for j in py:
            places[keys_b[j]].append(j)
        pairs, at = [], -1
        for i in px:
            found = bisect.bisect_right(places[keys_a[i]], at)
            if found < len(places[keys_a[i]]):
                at = places[keys_a[i]][found]
                pairs.append((i, at))
        return pairs

    def best(i: int, j: int) -> int:
        nonlocal spent
        if keys_a[i] != keys_b[j]:
            return 0
        if (i, j) in sizes:
            return sizes[i, j]
        px, py = kids_a[i], kids_b[j]
        n, m = len(px), len(py)
        spent += n * m
        if n * m > NODE_CELLS or spent > ALL_CELLS:
            pairs = in_order(px, py)
            sizes[i, j], chosen[i, j] = 1 + sum(best(x, y) for x, y in pairs), pairs
            return sizes[i, j]
        score = [[0] * (m + 1) for _ in range(n + 1)]
        for r, x in enumerate(px, 1):
            for c, y in enumerate(py, 1):
                score[r][c] = max(score[r - 1][c], score[r][c - 1], score[r - 1][c - 1] + best(x, y))
        pairs = []
        r, c = n, m
        while r and c:
            w = best(px[r - 1], py[c - 1])
            if w and score[r][c] == score[r - 1][c - 1] + w:
                pairs.append((px[r - 1], py[c - 1]))
                r, c = r - 1, c - 1
            elif score[r][c] == score[r - 1][c]:
                r -= 1
            else:
                c -= 1
        sizes[i, j], chosen[i, j] = score[n][m] + 1, pairs
        return sizes[i, j]

    out: dict[int, int] = {}
    todo = [(0, 0)] if best(0, 0) else []
    while todo:
        i, j = todo.pop()
        out[i] = j
        todo += chosen[i, j]
    return dict(sorted(out.items()))


def tree_text(t: Tree) -> str:
    return json.dumps(t, separators=(",", ":"))


def as_tree(text: str) -> Tree:
    def build(x) -> Tree:
        return x[0], x[1], tuple(build(c) for c in x[2])

    return build(json.loads(text))


def block_slots(page: Page, order: list[tuple[Node, ...]]) -> list[tuple[int, int, int]]:
    """(tree node, digest of the text, block) of each text block; a text that a slot repeats counts once in it."""
    out = []
    for k, nodes in enumerate(order):
        for n in nodes:
            out += [(k, _digest(page.texts[b]), b) for b in n.blocks]
    return out


def _digest(text: str) -> int:
    h = xxhash.xxh3_64_intdigest(text)
    return h - (1 << 64) if h >> 63 else h


def tree_id(host: str, tree: str) -> str:
    return xxhash.xxh3_128_hexdigest(host + "\n" + tree)


def host_column(url: str = "url"):
    return F.lower(F.coalesce(F.regexp_extract(F.coalesce(F.col(url), F.lit("")), r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]+)", 1), F.lit("")))


SLOTS = "host string, tree_id string, tree string, page long, slots array<struct<at:int,digest:long>>"


def page_slots(pages: DataFrame) -> DataFrame:
    """Per page its tree, the digest of all its texts and that of each text block."""

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in parts:
            rows = []
            for host, source in zip(pdf["host"], pdf["html"]):
                if not source:
                    continue
                page = parse(source)
                tree, order = collapse(page.root)
                found = sorted({(k, d) for k, d, _ in block_slots(page, order)})
                text = tree_text(tree)
                rows.append((host, tree_id(host, text), text, _digest("\n".join(page.texts)), [{"at": k, "digest": d} for k, d in found]))
            yield pd.DataFrame(rows, columns=["host", "tree_id", "tree", "page", "slots"])

    return pages.select("host", "html").mapInPandas(run, SLOTS)


def induce(pages: DataFrame, least_pages: int = LEAST_PAGES) -> DataFrame:
    """(tree_id, constant): for each tree of each host, the tree nodes and digests of the texts that are template."""
    tables = Tables(pages.sparkSession)
    with arrow_rows(pages.sparkSession, BATCH_ROWS):
        read = tables.keep(page_slots(pages), "slots")
    # copies of a page count once
    once = tables.keep(read.groupBy("host", "tree_id", "page").agg(F.first("slots").alias("slots")), "slots")
    trees = once.groupBy("host", "tree_id").agg(F.count("*").alias("pages"))
    spelled = read.groupBy("tree_id").agg(F.first("tree").alias("tree"))
    pivots = trees.groupBy("host").agg(F.max_by("tree_id", F.struct("pages", "tree_id")).alias("pivot_id"), F.sum("pages").alias("host_pages"))

    @F.pandas_udf("map<int,int>")
    def align(tree: pd.Series, pivot: pd.Series) -> pd.Series:
        return pd.Series([tree_match(as_tree(a), as_tree(b)) for a, b in zip(tree, pivot)], dtype=object)

    with_pivot = trees.join(pivots, "host").join(spelled, "tree_id").join(spelled.withColumnsRenamed({"tree_id": "pivot_id", "tree": "pivot"}), "pivot_id")
    aligned = tables.keep(with_pivot.select("host", "tree_id", "pages", "host_pages", align("tree", "pivot").alias("to_pivot")), "aligned")
    counted = once.select("tree_id", F.explode("slots").alias("slot")).groupBy("tree_id", F.col("slot.at").alias("at"), F.col("slot.digest").alias("digest")).agg(F.count("*").alias("pages"))
    places = aligned.select("host", "tree_id", "host_pages", F.explode("to_pivot").alias("at", "slot"))
    placed = tables.keep(counted.join(places, ["tree_id", "at"]), "placed")
    # a slot is on all pages of the trees that have it
    having = aligned.select("host", "tree_id", "pages", F.explode("to_pivot").alias("at", "slot")).groupBy("host", "slot").agg(F.sum("pages").alias("slot_pages"))
    texts = placed.groupBy("host", "slot", "digest").agg(F.sum("pages").alias("pages"), F.max("host_pages").alias("host_pages"))
    enough = (F.col("pages") >= CONSTANT * F.col("slot_pages")) & (F.col("pages") >= LEAST_SHARE * F.col("host_pages")) & (F.col("pages") >= least_pages)
    constant = texts.join(having, ["host", "slot"]).where(enough).select("host", "slot", "digest")
    held = placed.join(constant, ["host", "slot", "digest"], "left_semi").groupBy("tree_id").agg(F.collect_list(F.struct("at", "digest")).alias("constant"))
    out = tables.keep(held, "wrappers")
    tables.drop_all_but(out)
    return out


Constant = frozenset  # of (tree node, digest)


def main_text(source: str | None, host: str = "", templates: dict[str, Constant] | None = None, constant: Constant | None = None) -> str:
    """The main text of one page, given the template texts of its tree."""
    if not source:
        return ""
    page = parse(source)
    template: set[int] = set()
    if templates or constant:
        tree, order = collapse(page.root)
        if templates is not None:
            constant = templates.get(tree_id(host, tree_text(tree)), frozenset())
        if constant:
            template = template_blocks(page, order, constant)
    content = [b for b in range(len(page.texts)) if not page.bad[b]]
    if any(page.article[b] for b in content):
        content = [b for b in content if page.article[b]]
        letters = sum(len(page.texts[b]) for b in content)
        if 2 * sum(len(page.texts[b]) for b in content if b in template) > letters:
            template = set()
    left = [b for b in content if b not in template] or content
    return "\n\n".join(page.texts[b] for b in left)


def template_blocks(page: Page, order: list[tuple[Node, ...]], constant: Constant) -> set[int]:
    """The constant blocks of slots of which they are half of the letters or more."""
    letters: Counter[int] = Counter()
    found: dict[int, list[int]] = defaultdict(list)
    for k, d, b in block_slots(page, order):
        letters[k] += len(page.texts[b])
        if (k, d) in constant:
            found[k].append(b)
    return {b for k, blocks in found.items() if 2 * sum(len(page.texts[b]) for b in blocks) >= letters[k] for b in blocks}


def extract(pages: DataFrame, least_pages: int = LEAST_PAGES, broadcast_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """pages with host and main text; columns of pages named host or text give way."""
    plain = pages.drop("host", "text").withColumn("host", host_column())
    learned = induce(plain, least_pages)
    size = learned.agg(F.sum(F.lit(150) + 130 * F.size("constant")).alias("bytes")).first()["bytes"] or 0
    spark = pages.sparkSession
    if size <= broadcast_bytes:
        rows = learned.collect()  # at most broadcast_bytes
        sent = spark.sparkContext.broadcast({r["tree_id"]: frozenset((c["at"], c["digest"]) for c in r["constant"]) for r in rows})

        @F.pandas_udf("string")
        def read(parts: Iterator[tuple[pd.Series, pd.Series]]) -> Iterator[pd.Series]:
            for hosts, sources in parts:
                yield pd.Series([main_text(s, h, sent.value) for h, s in zip(hosts, sources)], dtype=object)

        return plain.withColumn("text", read("host", "html"))

    @F.pandas_udf("string")
    def own_tree(hosts: pd.Series, sources: pd.Series) -> pd.Series:
        return pd.Series([tree_id(h, tree_text(collapse(parse(s or "").root)[0])) for h, s in zip(hosts, sources)], dtype=object)

    @F.pandas_udf("string")
    def read_joined(sources: pd.Series, constants: pd.Series) -> pd.Series:
        return pd.Series([main_text(s, constant=None if c is None else frozenset((int(x["at"]), int(x["digest"])) for x in c)) for s, c in zip(sources, constants)], dtype=object)

    keyed = plain.withColumn("_tree", own_tree("host", "html"))
    return keyed.join(learned.withColumnRenamed("tree_id", "_tree"), "_tree", "left").withColumn("text", read_joined("html", "constant")).drop("_tree", "constant")
