"""Main text of HTML pages by a site style tree.

The pages of a host are merged into one tree of style nodes (path of tags and classes).
Two things are counted at a node: the texts found there (content) and the
sequence of child tags (presentation), each by the number of pages that have it. A text that
m_f of the node's m pages share has entropy log(m_f) / log(m): 0 if it is one page's own, 1
if it is on all. A node's importance is one minus the mean entropy, content and presentation
weighted. The tree holds all blocks of a page, and branches of low importance are removed from each page,
inside of article and main elements too. There, only branches with a class of their own are at stake: the
article itself and its bare paragraphs are kept however often other pages repeat them, since copies of an article
are articles too. What is shown on few pages, or differs from page to page, the tree cannot tell from
the article; of the blocks that it leaves, those go whose tag, role or class name says what they are
(menus, headers, footers, sidebars, notices, adverts, forms, reader comments), and on a page with an article or
main element those outside of it. Where the tree would leave nothing of a page, its decisions for that page are dropped.

Counts are summed inside each batch before the shuffle, so a host with a third of all pages
sends one row per distinct text and batch. The tree comes back to the pages by a join on
host that broadcasts only a counted small tree.

Null or empty html gives empty text; a url without host joins the pages of the empty host;
a page's text does not depend on row order; repeated rows are pages of their own, also with null page_id. An empty
table gives an empty result; columns other than page_id, url and html are ignored. A page is read in time that grows
with its length alone: an unclosed tag, quote or comment reaches to the end of the page.
"""

from __future__ import annotations

import html as entities
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from uniqwin.llm.common import lean, materialise, table

#: Share of content in a node's importance; the rest is presentation.
CONTENT = 0.9
#: Importance below which a branch goes, and pages a node must be seen on for that.
LOW, LEAST_PAGES = 0.35, 3

#: Element names by role in a page (fixed values).
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = "script|style|noscript|template|textarea|title|iframe|svg|math|object|canvas|xmp|noembed|noframes"
BLOCKS = frozenset(
    "address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul caption".split()
)
NOISE = frozenset("nav header footer aside form button select option menu dialog label input fieldset head".split())
ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar toolbar".split())
MAIN = frozenset(("article", "main"))
CLOSES_P = BLOCKS - {"html", "body"}
SAME = {"li": {"ul", "ol", "menu"}, "dt": {"dl"}, "dd": {"dl"}, "tr": {"table", "tbody", "thead", "tfoot"}, "td": {"tr", "table"}, "th": {"tr", "table"}, "option": {"select"}}
#: Words of class and id names that tell a branch's part in the page (fixed values).
HINT = re.compile(
    r"(?:^|[-_ ])(?:ad|ads|adv|advert|adverts|advertisement|advertising|adsense|adbox|banner|promo|promotion|sponsor|sponsored|nav|navbar|navigation|menu|breadcrumb|breadcrumbs|topbar|footer|foot|colophon|sidebar|side|aside|widget|widgets|related|recommended|recommendations|cookie|cookies|consent|gdpr|notice|notices|notification|popup|modal|overlay|newsletter|subscribe|subscription|signup|login|share|sharing|social|comment|comments|commentlist|respond|disqus|discussion|replies|reply|search|pager|pagination|toolbar|legal|copyright|disclaimer|skip|hidden|tags|metadata)(?:$|[-_ 0-9])",
    re.I,
)

#: Outside of an article also these; inside they hold its title.
HEAD_HINT = re.compile(r"(?:^|[-_ ])(?:header|masthead)(?:$|[-_ 0-9])", re.I)
#: What makes an article element a comment or a teaser; its other classes are those of the article.
MAIN_HINT = re.compile(r"(?:^| )(?:comment|comments|reply|related|teaser|promo|ad|advert|sponsored)(?:$|[-_ 0-9])", re.I)
#: "has-sidebar" and the like speak of a neighbour.
SPEAKS_OF = re.compile(r"(?:^| )(?:has|with|no|without|is|not)[-_][^ ]*", re.I)

_INSIDE = r"(?:[^>\"']++|\"[^\"]*+\"|'[^']*+'|[\"'])*+"
TOKEN = re.compile(
    rf"<!--(?:.*?-->|.*+)|<!\[CDATA\[(?:.*?\]\]>|.*+)|<(?P<raw>{RAW})(?![^\s/>]){_INSIDE}(?:>|\Z)(?:.*?</(?P=raw)(?![^\s/>])[^>]*+(?:>|\Z)|.*+)|<(?P<end>/?)(?P<tag>[a-zA-Z][^\s/>]*+)(?P<attrs>{_INSIDE})(?:>|\Z)|<[!?/][^>]*+(?:>|\Z)",
    re.S | re.I,
)
#: One whole attribute, so that no value is searched for names.
ATTRIBUTE = re.compile(r"(?P<name>[^\s/>=]+)(?:\s*=\s*(?:\"(?P<a>[^\"]*)\"|'(?P<b>[^']*)'|(?P<c>[^\s>]+)))?")
SPACES = re.compile(r"\s+")


@dataclass
class Node:
    tag: str
    path: str
    noise: bool
    main: bool
    styled: bool = False
    children: list[str] = field(default_factory=list)


@dataclass(frozen=True)
class Block:
    """A run of text of one style node: its path, whether names mark it, whether it is in the main element, and there below a class."""

    path: str
    text: str
    noise: bool
    main: bool
    styled: bool

    def node(self, site: str) -> int:
        return key(site, self.path, "marked") if self.noise else key(site, self.path)


#: Characters of a path that are kept; a longer one goes on from its hash.
PATH = 2000


def attributes(text: str) -> dict[str, str]:
    out: dict[str, str] = {}
    for m in ATTRIBUTE.finditer(text):
        out.setdefault(m["name"].lower(), m["a"] or m["b"] or m["c"] or "")  # the first of a name counts
    return out


def parse(page: str) -> tuple[list[Block], list[tuple[str, str]]]:
    """The blocks in page order, and (style path, child tags) of elements."""
    stack = [Node("", "", False, False)]
    blocks: list[Block] = []
    shapes: list[tuple[str, str]] = []
    parts: list[str] = []
    where: list[Node] = [stack[0]]
    opened: dict[str, list[int]] = {}  # places in the stack by tag
    outer: list[int] = [0]  # places of the block elements

    def flush() -> None:
        if parts:
            text = " ".join(entities.unescape("".join(parts)).split())
            parts.clear()
            if text:
                at = where[0]
                blocks.append(Block(at.path, text, at.noise, at.main, at.styled))

    def add(text: str) -> None:
        if not parts or (where[0].path != stack[-1].path and not text.isspace() and all(p.isspace() for p in parts)):
            where[0] = stack[-1]
        elif where[0].noise and not stack[-1].noise and text.strip():
            flush()
            where[0] = stack[-1]
        parts.append(text)

    def close(depth: int) -> None:
        while len(stack) > depth:
            node = stack.pop()
            opened[node.tag].pop()
            if node.tag in BLOCKS:
                outer.pop()
                flush()
            if node.children:
                shapes.append((node.path, " ".join(node.children)))

    def last(tags) -> int:
        return max((opened[t][-1] for t in tags if opened.get(t)), default=0)

    at = 0
    for m in TOKEN.finditer(page):
        if m.start() > at:
            add(page[at : m.start()])
        at = m.end()
        if m["tag"] is None:
            if page.startswith("<![CDATA[", m.start()):
                add(m[0][9:].removesuffix("]]>"))
            continue
        tag = m["tag"].lower()
        if m["end"]:
            if tag in BLOCKS:
                flush()
            place = last((tag,))
            if place and (tag in BLOCKS or place > outer[-1]):  # else a stray inline end
                close(place)
            continue
        if tag == "br":
            add(" ")
            continue
        if tag in CLOSES_P:
            flush()
            if stack[outer[-1]].tag == "p":
                close(outer[-1])
            if tag in SAME:
                like = next((pair for pair in (("dt", "dd"), ("td", "th")) if tag in pair), (tag,))
                place = last(like)
                if place > last(SAME[tag]):
                    close(place)
        if tag in VOID:
            continue
        top = stack[-1]
        a = attributes(m["attrs"])
        name = f"{a.get('class', '')} {a.get('id', '')}".strip()
        if tag in ("body", "html") or not name:
            hinted = False
        elif tag in MAIN:
            hinted = bool(MAIN_HINT.search(name))
        else:
            name = SPEAKS_OF.sub("", name)
            hinted = bool(HINT.search(name)) or (not top.main and bool(HEAD_HINT.search(name)))
        noise = top.noise or (tag in NOISE and not (tag == "header" and top.main)) or hinted or a.get("role", "").lower() in ROLES or "hidden" in a or a.get("aria-hidden") == "true"
        main = (top.main and not noise) or ((tag in MAIN or a.get("role") == "main") and not noise)
        path = f"{top.path}/{tag}.{'.'.join(sorted(a.get('class', '').split()))}" if tag in BLOCKS else top.path
        if len(path) > PATH:
            path = f"#{key(path)}"
        if tag in BLOCKS and (not top.children or top.children[-1] != tag):
            top.children.append(tag)
        if not m["attrs"].endswith("/") or tag in BLOCKS:
            opened.setdefault(tag, []).append(len(stack))
            if tag in BLOCKS:
                outer.append(len(stack))
            stack.append(Node(tag, path, noise, main, top.styled or (top.main and tag in BLOCKS and bool(a.get("class")))))
    if at < len(page):
        add(page[at:])
    flush()
    close(1)
    return blocks, shapes


def host(url: str | None) -> str:
    m = re.match(r"\s*(?:[a-zA-Z][a-zA-Z0-9+.-]*:)?//(?:[^/?#@]*@)?([^/?#:]*)", url or "")
    return m[1].lower() if m else ""


def key(*parts: str) -> int:
    return xxhash.xxh3_64_intdigest("\0".join(parts)) - (1 << 63)


def style_counts(pages: DataFrame) -> DataFrame:
    """(node, feature, kind, n): on how many pages each content or presentation feature of a host's style node is."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            seen: Counter[tuple[int, int, int]] = Counter()
            for url, page in zip(batch.column(1).to_pylist(), batch.column(2), strict=True):
                site = host(url)
                blocks, shapes = parse(page.as_py() or "")
                own = {(b.node(site), key(b.text), 0) for b in blocks} | {(key(site, path), key(shape), 1) for path, shape in shapes}
                seen.update(own | {(node, 0, 2) for node in {n for n, _, _ in own}})
            rows = list(seen.items())
            yield pa.RecordBatch.from_arrays(
                [pa.array([r[0][i] for r in rows], kind) for i, kind in enumerate((pa.int64(), pa.int64(), pa.int32()))] + [pa.array([r[1] for r in rows], pa.int64())], ["node", "feature", "kind", "n"]
            )

    return pages.mapInArrow(lean(run), "node long, feature long, kind int, n long").groupBy("node", "feature", "kind").agg(F.sum("n").alias("n"))


def importance(counts: DataFrame) -> DataFrame:
    """(node, pages, importance): one minus the mean entropy of the node's features, by occurrence."""
    by = counts.groupBy("node").agg(
        F.max(F.when(F.col("kind") == 2, F.col("n"))).alias("pages"),
        *(F.sum(F.when(F.col("kind") == k, F.col("n"))).alias(f"n{k}") for k in (0, 1)),
        *(F.sum(F.when(F.col("kind") == k, F.col("n") * F.log(F.col("n").cast("double")))).alias(f"h{k}") for k in (0, 1)),
    )
    log_m = F.log(F.col("pages").cast("double"))
    part = [F.when(F.col("pages") > 1, 1 - F.coalesce(F.col(f"h{k}") / F.col(f"n{k}") / log_m, F.lit(1.0))).otherwise(F.lit(1.0)) for k in (0, 1)]
    content = F.col("n0").isNotNull()
    return by.select("node", "pages", F.when(content, CONTENT * part[0] + (1 - CONTENT) * part[1]).otherwise(part[1]).alias("importance"))


def sifted(page: str, site: str, low: frozenset[int]) -> tuple[str, int, int, int]:
    """Main text, number of blocks, and how many of them went by the tree and by names."""
    blocks, _ = parse(page)
    inside = any(b.main and not b.noise for b in blocks)
    named = [b.noise or (inside and not b.main) for b in blocks]
    gone = [b.node(site) in low and (not b.main or b.styled) for b in blocks]
    if all(g or n for g, n in zip(gone, named, strict=True)):
        gone = [False] * len(blocks)
    text = "\n".join(b.text for b, g, n in zip(blocks, gone, named, strict=True) if not g and not n)
    return text, len(blocks), sum(gone), sum(n and not g for g, n in zip(gone, named, strict=True))


def page_text(page: str, site: str, low: frozenset[int]) -> str:
    return sifted(page, site, low)[0]


def main_text(pages: DataFrame, low: float = LOW, least_pages: int = LEAST_PAGES) -> DataFrame:
    """Per row of ``pages``: page_id, url, text, n_chars, and numbers of blocks: all, removed by the tree, of the rest removed by names."""
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html"))
    nodes = importance(style_counts(rows)).filter((F.col("importance") < low) & (F.col("pages") >= least_pages)).select("node")
    removed = materialise(nodes, "style-tree")

    count = removed.limit(SMALL_TREE + 1).count()
    low_nodes = frozenset(r["node"] for r in removed.collect()) if count <= SMALL_TREE else None

    def clean(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            have = [frozenset(x or ()) for x in batch.column(3).to_pylist()] if batch.num_columns > 3 else [low_nodes] * batch.num_rows
            urls = batch.column(1).to_pylist()
            rows = [sifted(page.as_py() or "", host(url), gone) for url, page, gone in zip(urls, batch.column(2), have, strict=True)]
            cells = [pa.array([r[0] for r in rows], pa.string()), pa.array([len(r[0]) for r in rows], pa.int64()), *(pa.array([r[i] for r in rows], pa.int64()) for i in (1, 2, 3))]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *cells], ["page_id", "url", "text", "n_chars", "n_blocks", "n_by_tree", "n_by_names"])

    schema = "page_id long, url string, text string, n_chars long, n_blocks long, n_by_tree long, n_by_names long"
    if low_nodes is not None:
        return rows.mapInArrow(lean(clean), schema)
    return with_nodes(rows, removed).mapInArrow(lean(clean), schema)


#: Removed style nodes up to which every task gets them all (8 bytes each); beyond it they are joined to their pages.
SMALL_TREE = 200_000


def with_nodes(rows: DataFrame, removed: DataFrame) -> DataFrame:
    """``rows`` with the removed nodes of each page, by a join on node that moves keys, and pages once."""

    def nodes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            pairs = [(p, n) for p, url, page in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True) for n in {b.node(host(url)) for b in parse(page.as_py() or "")[0]}]
            yield pa.RecordBatch.from_arrays([pa.array([p for p, _ in pairs], pa.int64()), pa.array([n for _, n in pairs], pa.int64())], ["page_id", "node"])

    lists = rows.mapInArrow(lean(nodes), "page_id long, node long").join(removed.hint("merge"), "node").groupBy("page_id").agg(F.collect_set("node").alias("gone"))
    return rows.join(lists.withColumnRenamed("page_id", "_page").hint("merge"), F.col("page_id").eqNullSafe(F.col("_page")), "left").select("page_id", "url", "html", "gone")


def op2_site_style_tree(spark, sf_dir):
    """Main text of the whole pages table."""
    return main_text(table(spark, sf_dir, "pages"))
