"""Main text of web pages by wrapper induction.

Pages of a host come from few templates.  Each page's DOM tree (runs of equal siblings folded) is aligned with a reference
page of its host by simple tree matching: the largest order-preserving matching of equal labels.  Counted over all different
pages of the host, a reference node whose text stays the same is template; nodes whose text varies are slots.  The wrapper's
content node is found by going down from the body while one child holds all of the varying text.  A page's text is what stands
in its outermost article or main elements, or else under the node aligned with the content node, without nodes whose text is
the template's and without nodes that are or name themselves menus, headers, footers, sidebars, notices, adverts, forms or
comments.  A name decides only for nodes that hold no article or main element, and not where nothing else would be left.  Pages
that do not align fall back on their body.

Defined results: null or empty html gives the empty text; pages without a host form one host; hosts with under three different
pages have no template; rows that repeat are extracted alike and count once for the template; an empty table gives an empty
result; further columns are ignored.  Sibling lists whose product exceeds ``DP_CELLS`` are aligned by the
same rule in another form, row by row; elements nested more than ``MAX_DEPTH`` deep are laid out at that depth.
"""

from __future__ import annotations

import html as entities
import json
import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from derivex.llm.common import checked_broadcast, stash

MAX_DEPTH = 150
DP_CELLS = 250_000
LEAST_PAGES = 3
CONSTANT_SHARE = 0.8
SALTS = 16
#: A host table up to so many bytes is broadcast; a larger one is joined over (host, salt).
BROADCAST_BYTES = 32 << 20
#: Groups of copied pages that are sent to every reader; beyond, they are joined by hash.
BROADCAST_COPIES = 500_000

# Element classes of HTML.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript iframe xmp".split())
BLOCK = frozenset("address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr html legend li main menu nav ol optgroup option p pre section summary table tbody td tfoot th thead tr ul".split())
CLOSES_P = BLOCK - frozenset("body html caption tbody td tfoot th thead tr li dd dt option optgroup legend summary".split())
SAME = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
SCOPE = frozenset("ul ol dl table article section main aside nav div body html td th blockquote".split())
# What names itself not content.
DROP_TAGS = frozenset("head nav header footer aside form script style noscript template iframe button select textarea svg object dialog menu canvas audio video".split())
DROP_ROLES = frozenset("navigation banner contentinfo complementary search dialog alert alertdialog form menu menubar toolbar".split())
DROP_WORDS = frozenset("""ad ads advert adverts advertisement advertising banner sidebar menu nav navbar navigation breadcrumb breadcrumbs cookie cookies
consent gdpr notice notices popup modal overlay comment comments commentlist disqus reply replies footer masthead promo sponsor sponsored related
recommended share sharing social subscribe subscription newsletter widget toolbar pagination pager skip copyright""".split())
# Reader comments, which may be longer than the article; words that say that a name is about something else.
COMMENT_WORDS = frozenset("comment comments commentlist disqus reply replies".split())
ABOUT_WORDS = frozenset("has no not with without is hide".split())

_TAG = re.compile(r"""<!--.*?(?:-->|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>"']|"[^"]*"|'[^']*')*)>|<(/?)([a-zA-Z][^\s/>]*)([^>]*)(?:>|\Z)""", re.S)
_ATTR = re.compile(r"""([a-zA-Z_:-]+)\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+)""")
_RAW_END = {x: re.compile(rf"</{x}[\s/>]", re.I) for x in RAW}


@dataclass(slots=True)
class Node:
    tag: str
    label: str
    drop: bool
    named: bool = False  # dropped for its name alone
    items: list = field(default_factory=list)  # texts and nodes in page order


def _element(tag: str, attrs: str) -> Node:
    label, drop = tag, tag in DROP_TAGS
    if attrs and "=" in attrs:
        own = {k.lower(): v.strip("\"'") for k, v in _ATTR.findall(attrs)}
        name = own.get("class", "")
        label = f"{tag}.{name}" if name else tag
        parts = [set(re.split(r"[^a-z0-9]+", x)) for x in f"{name} {own.get('id', '')}".lower().split()]
        words = set().union(*(x for x in parts if not x & ABOUT_WORDS))
        named = bool(words & DROP_WORDS) and tag not in ("body", "html", "main", "article") and not words & COMMENT_WORDS
        drop = drop or bool(words & COMMENT_WORDS) and tag not in ("body", "html", "main", "article") or own.get("role", "") in DROP_ROLES or own.get("aria-hidden") == "true" or "hidden" in re.split(r"[\s=]+", re.sub(r'"[^"]*"', "", attrs))
        if own.get("role") == "main":
            label = f"main.{name}"
        return Node(tag, label, drop or named, named and not drop)
    return Node(tag, label, drop)


def parse(page: str) -> Node:
    """Tolerant DOM tree; unclosed elements end with their parents, as browsers do for paragraphs and list items."""
    root = Node("html", "html", False)
    stack, at, n = [root], 0, len(page)
    in_article = 0
    while at < n:
        m = _TAG.search(page, at)
        if not m:
            stack[-1].items.append(page[at:])
            break
        if m.start() > at:
            stack[-1].items.append(page[at : m.start()])
        at = m.end()
        tag = m[2] or m[5]
        if not tag:
            continue
        tag, closing, attrs = tag.lower(), m[1] or m[4], m[3] or m[6] or ""
        if closing:
            for i in range(len(stack) - 1, 0, -1):
                if stack[i].tag == tag:
                    in_article -= sum(x.tag == "article" for x in stack[i:])
                    del stack[i:]
                    break
                if stack[i].tag in SCOPE and tag not in SCOPE:
                    break
            else:
                if tag == "p":
                    pass
            continue
        if tag == "html":
            continue
        if tag in CLOSES_P or tag in SAME:
            for i in range(len(stack) - 1, 0, -1):
                if stack[i].tag in SAME.get(tag, ()) or stack[i].tag == "p" and tag in CLOSES_P:
                    del stack[i:]
                    break
                if stack[i].tag in SCOPE:
                    break
        node = _element(tag, attrs)
        if tag == "header" and in_article:
            node.drop = False
        if tag in ("article", "main") or node.label.startswith("main."):
            for x in stack:
                if x.named:
                    x.drop = x.named = False
        stack[-1].items.append(node)
        if tag in VOID or attrs.endswith("/") and tag not in BLOCK:
            continue
        if tag in RAW:
            end = _RAW_END[tag].search(page, at)
            if tag in ("title", "textarea"):
                node.items.append(page[at : end.start() if end else n])
            at = n if not end else (page.find(">", end.start()) + 1 or n)
            continue
        if len(stack) < MAX_DEPTH:
            stack.append(node)
            in_article += tag == "article"
    return root


@dataclass(slots=True)
class Fold:
    """A run of equal siblings: its members, its children folded likewise, and its number in page order."""

    label: str
    members: list
    children: list = field(default_factory=list)
    number: int = -1
    size: int = 1

    def text(self) -> str:
        return " ".join(" ".join(x for x in m.items if isinstance(x, str)) for m in self.members)


def fold(root: Node) -> tuple[Fold, list[Fold]]:
    order: list[Fold] = []

    def build(members: list[Node]) -> Fold:
        own = Fold(members[0].label, members, number=len(order))
        order.append(own)
        run: list[Node] = []
        for child in (x for m in members for x in m.items if isinstance(x, Node)):
            if run and run[-1].label != child.label:
                own.children.append(build(run))
                run = []
            run.append(child)
        if run:
            own.children.append(build(run))
        own.size = 1 + sum(x.size for x in own.children)
        return own

    return build([root]), order


def simple_tree_matching(a: Fold, b: Fold, pairs: list[tuple[int, int]] | None = None) -> int:
    """Size of the largest matching of two trees with equal roots; with ``pairs``, also the matched numbers."""
    if a.label != b.label:
        return 0
    if pairs is not None:
        pairs.append((a.number, b.number))
    n, m = len(a.children), len(b.children)
    if not n or not m:
        return 1
    if n * m > DP_CELLS:
        return 1 + _wide_matching(a.children, b.children, pairs)
    best = [[0] * (m + 1) for _ in range(n + 1)]
    own = [[0] * m for _ in range(n)]
    for i, x in enumerate(a.children):
        for j, y in enumerate(b.children):
            w = own[i][j] = simple_tree_matching(x, y) if x.label == y.label else 0
            best[i + 1][j + 1] = max(best[i][j + 1], best[i + 1][j], best[i][j] + w)
    if pairs is not None:
        i, j, chosen = n, m, []
        while i and j:
            if own[i - 1][j - 1] and best[i][j] == best[i - 1][j - 1] + own[i - 1][j - 1]:
                chosen.append((i - 1, j - 1))
                i, j = i - 1, j - 1
            elif best[i][j] == best[i - 1][j]:
                i -= 1
            else:
                j -= 1
        for i, j in reversed(chosen):
            simple_tree_matching(a.children[i], b.children[j], pairs)
    return 1 + best[n][m]


def _wide_matching(a: list[Fold], b: list[Fold], pairs: list[tuple[int, int]] | None) -> int:
    """The same matching of long sibling lists, row by row: equal subtrees are compared once, and of the table's rows every
    root of their number is kept, from which the way back computes the rows between again."""
    kinds: dict[tuple, int] = {}

    def kind(x: Fold) -> int:
        return kinds.setdefault((x.label, *map(kind, x.children)), len(kinds))

    kind_a, kind_b = [kind(x) for x in a], [kind(x) for x in b]
    first_of, at = np.unique(np.array(kind_b), return_index=True, return_inverse=True)[1:]
    known: dict[int, np.ndarray] = {}

    def weights(i: int) -> np.ndarray:
        if kind_a[i] not in known:
            known[kind_a[i]] = np.array([simple_tree_matching(a[i], b[j]) if a[i].label == b[j].label else 0 for j in first_of], np.int32)
        return known[kind_a[i]][at]

    def following(row: np.ndarray, i: int) -> np.ndarray:
        return np.append(np.int32(0), np.maximum.accumulate(np.maximum(row[1:], row[:-1] + weights(i)))).astype(np.int32)

    n, m = len(a), len(b)
    step = max(1, int(n**0.5))
    row, kept = np.zeros(m + 1, np.int32), []
    for i in range(n):
        if i % step == 0:
            kept.append(row)
        row = following(row, i)
    if pairs is not None:
        i, j, chosen, rows, low = n, m, [], [], n
        while i and j:
            if i <= low:
                low = (i - 1) // step * step
                rows = [kept[low // step]]
                for k in range(low, i):
                    rows.append(following(rows[-1], k))
                own = weights(i - 1)
            here, above = rows[i - low], rows[i - 1 - low]
            if own[j - 1] and here[j] == above[j - 1] + own[j - 1]:
                chosen.append((i - 1, j - 1))
                i, j = i - 1, j - 1
            elif here[j] == above[j]:
                i -= 1
            else:
                j -= 1
                continue
            own = weights(i - 1) if i else own
        for i, j in reversed(chosen):
            simple_tree_matching(a[i], b[j], pairs)
    return int(row[m])


def skeleton(page: str | None) -> str:
    """Labels, nesting and text hashes of a page's folded tree, as JSON."""
    root, _ = fold(parse(page or ""))

    def out(x: Fold) -> list:
        return [x.label, _digest(x.text()), int(all(m.drop for m in x.members)), [out(c) for c in x.children]]

    return json.dumps(out(root), separators=(",", ":"))


def _digest(text: str) -> str:
    import hashlib

    squeezed = " ".join(text.split())
    return hashlib.md5(squeezed.encode()).hexdigest()[:12] if squeezed else ""


def _load(data: str) -> tuple[Fold, list[Fold], list[str], list[bool]]:
    order: list[Fold] = []
    texts: list[str] = []
    drops: list[bool] = []

    def build(x: list) -> Fold:
        own = Fold(x[0], [], number=len(order))
        order.append(own)
        texts.append(x[1])
        drops.append(bool(x[2]))
        own.children = [build(c) for c in x[3]]
        own.size = 1 + sum(c.size for c in own.children)
        return own

    return build(json.loads(data)), order, texts, drops


def _same(own: Fold, text: str) -> bool:
    return _digest(own.text()) == text


def node_counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Partial counts per (host, reference node) of one partition: pages aligned, pages with the same text, varying characters."""
    seen: dict[tuple[str, int], list[int]] = {}
    refs: dict[str, tuple] = {}
    for batch in batches:
        for host, page, ref in zip(*(batch.column(i).to_pylist() for i in range(3))):
            if host not in refs:
                if len(refs) > 2000:
                    yield from _emit(seen)
                    seen, refs = {}, {}
                refs[host] = _load(ref)
            tree, _, texts, _ = refs[host]
            own, order = fold(parse(page or ""))
            pairs: list[tuple[int, int]] = []
            simple_tree_matching(tree, own, pairs)
            for r, k in pairs:
                text = order[k].text()
                same = _same(order[k], texts[r])
                got = seen.setdefault((host, r), [0, 0, 0])
                got[0] += 1
                got[1] += same
                got[2] += len(text)
    yield from _emit(seen)


def _emit(seen: dict) -> Iterator[pa.RecordBatch]:
    if seen:
        keys, values = zip(*seen.items())
        yield pa.RecordBatch.from_arrays([pa.array([k[0] for k in keys]), pa.array([k[1] for k in keys], pa.int32()), *(pa.array([v[i] for v in values], pa.int64()) for i in range(3))], names=["host", "node", "pages", "same", "chars"])


def induce(ref: str, nodes: list[tuple[int, int, int, int]]) -> tuple[int, list[int]]:
    """Content node and template nodes of a host from its reference and (node, pages, same, chars)."""
    tree, order, texts, drops = _load(ref)
    pages, same, chars = ([0] * len(order) for _ in range(3))
    for node, p, s, c in nodes:
        pages[node], same[node], chars[node] = p, s, c
    constant = [bool(texts[i]) and pages[i] >= LEAST_PAGES and same[i] >= CONSTANT_SHARE * pages[i] for i in range(len(order))]
    mass = [0] * len(order)

    def weigh(x: Fold) -> int:
        if not drops[x.number]:
            mass[x.number] = (0 if constant[x.number] else chars[x.number]) + sum(map(weigh, x.children))
        return mass[x.number]

    weigh(tree)
    at = tree
    while at.label.split(".")[0] not in ("article", "main"):
        heavy = max(at.children, key=lambda x: mass[x.number], default=None)
        if heavy is None or mass[heavy.number] < mass[at.number] or not mass[heavy.number] or heavy.label.split(".")[0] in ("p", "b", "i", "span", "a", "li", "td", "pre", "blockquote"):
            break
        at = heavy
    return at.number, [i for i, c in enumerate(constant) if c]


def _blocks(start: list[Node], template: set[int], by_name: bool = True) -> list[str]:
    """Texts of blocks in page order; ``template``: ids of nodes whose own text is left out; ``by_name``: drop nodes for their names."""
    out: list[str] = []
    held: list[str] = []

    def flush() -> None:
        text = " ".join(entities.unescape("".join(held)).split())
        held.clear()
        if text:
            out.append(text)

    todo: list = [*reversed(start)]
    while todo:
        x = todo.pop()
        if x is None:
            flush()
        elif isinstance(x, str):
            held.append(x)
        elif x.drop and (by_name or not x.named) or x.tag == "title":
            if x.tag in BLOCK:
                flush()
        elif x.tag == "br":
            held.append(" ")
        else:
            items = [i for i in x.items if not isinstance(i, str)] if id(x) in template else x.items
            if x.tag in BLOCK:
                flush()
                todo.append(None)
            todo += reversed(items)
    flush()
    return out


def _find(root: Node, wanted) -> list[Node]:
    """Outermost nodes that are wanted and not inside what is dropped, in page order."""
    out, todo = [], [root]
    while todo:
        x = todo.pop()
        if x.drop:
            continue
        if wanted(x):
            out.append(x)
        else:
            todo += reversed([i for i in x.items if isinstance(i, Node)])
    return out


def extract(page: str | None, tree: Fold, texts: list[str], content: int, constant: set[int]) -> str:
    """``tree`` and ``texts``: the reference and its nodes' digests; a node is left out if it is template and has the template's text."""
    root = parse(page or "")
    own, order = fold(root)
    pairs: list[tuple[int, int]] = []
    simple_tree_matching(tree, own, pairs)
    start = _find(root, lambda x: x.tag == "article" or x.label.split(".")[0] == "main")
    if not start:
        aligned = dict(pairs)
        start = order[aligned[content]].members if content in aligned else [root]
    template = {id(m) for r, k in pairs if r in constant and _same(order[k], texts[r]) for m in order[k].members}
    for own_start, left_out, by_name in ((start, template, True), (start, template, False), ([root], template, True), ([root], set(), True)):
        if found := _blocks(own_start, left_out, by_name):
            return "\n\n".join(found)
    return ""


def _extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    refs: dict[str, tuple] = {}
    for batch in batches:
        texts = []
        for host, page, ref, content, constant in zip(*(batch.column(i).to_pylist() for i in range(2, 7))):
            if host not in refs:
                if len(refs) > 2000:
                    refs = {}
                loaded = _load(ref)
                refs[host] = (loaded[0], loaded[2], content, set(constant))
            texts.append(extract(page, *refs[host]))
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string())], names=["page_id", "url", "text"])


def _with_host(pages: DataFrame) -> DataFrame:
    host = F.lower(F.coalesce(F.regexp_extract(F.col("url").cast("string"), r"^[a-zA-Z][a-zA-Z0-9+.-]*://([^/?#]*)", 1), F.lit("")))
    return pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), host.alias("host"), F.col("html").cast("string").alias("html"))


def _by_host(pages: DataFrame, hosts: DataFrame, size: int) -> DataFrame:
    """Pages with their host's row: by broadcast where the hosts' measured size allows it, else over (host, salt)."""
    if size <= BROADCAST_BYTES:
        return pages.join(F.broadcast(hosts), "host")
    spread = hosts.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    return pages.withColumn("salt", F.pmod(F.xxhash64("page_id", "url"), F.lit(SALTS)).cast("int")).join(spread, ["host", "salt"]).drop("salt")


def wrappers(pages: DataFrame) -> DataFrame:
    """One row per host: reference tree, content node, template nodes; counted over all pages."""
    named = _with_host(pages)
    # the reference: a complete page if there is one, by hash, so that it does not follow page order
    first = F.min_by(F.coalesce("html", F.lit("")), F.struct((~F.coalesce(F.rtrim("html").like("%</html>"), F.lit(False))).alias("cut"), F.xxhash64("page_id", "url").alias("h"), F.coalesce("html", F.lit(""))))
    to_tree = F.pandas_udf(lambda s: s.map(skeleton), "string")
    refs = stash(named.groupBy("host").agg(first.alias("html")).select("host", to_tree("html").alias("ref")))
    size = refs.agg(F.sum(F.length("ref"))).first()[0] or 0
    # of pages that repeat one counts, so that copies do not make an article a template; they are told by their hashes
    key = F.struct("page_id", "url")
    hashed = named.select("host", F.xxhash64("html").alias("h"), key.alias("k"))
    copies = hashed.groupBy("host", "h").agg(F.min("k").alias("k"), F.count("*").alias("n")).where("n > 1")
    copies = stash(copies.select("host", "h", "k"))
    each = named.select("page_id", "url", "host", "html")
    if not copies.isEmpty():
        each = each.withColumn("h", F.xxhash64("html")).join(checked_broadcast(copies, copies.count(), BROADCAST_COPIES), ["host", "h"], "left").where(F.col("k").isNull() | key.eqNullSafe(F.col("k"))).select("page_id", "url", "host", "html")
    counts = _by_host(each, refs, size).select("host", "html", "ref").mapInArrow(node_counts, "host string, node int, pages long, same long, chars long")
    summed = counts.groupBy("host", "node").agg(F.sum("pages").alias("pages"), F.sum("same").alias("same"), F.sum("chars").alias("chars"))
    gathered = summed.groupBy("host").agg(F.collect_list(F.struct("node", "pages", "same", "chars")).alias("nodes")).join(refs, "host")

    def build(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part in parts:
            found = [induce(r, [(x["node"], x["pages"], x["same"], x["chars"]) for x in nodes]) for r, nodes in zip(part.ref, part.nodes)]
            yield pd.DataFrame({"host": part.host, "ref": part.ref, "content": [a for a, _ in found], "constant": [b for _, b in found]})

    return stash(gathered.mapInPandas(build, "host string, ref string, content int, constant array<int>"))


def main_text(pages: DataFrame) -> DataFrame:
    """page_id, url and text of every row of ``pages`` (page_id, url, html)."""
    hosts = wrappers(pages)
    size = hosts.agg(F.sum(F.length("ref") + 4 * F.size("constant"))).first()[0] or 0
    return _by_host(_with_host(pages), hosts, size).select("page_id", "url", "host", "html", "ref", "content", "constant").mapInArrow(_extract, "page_id long, url string, text string")
