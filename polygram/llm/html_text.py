"""Main text of web pages by a site style tree.

Each page is cut into blocks, each with the path of block elements above it. The pages of a host are merged: an element
node of the tree is such a path; its styles are the child sequences that pages show there. Presentation importance is the
entropy of the styles over the pages that have the node; content importance of a leaf is one minus the mean entropy of its
texts over these pages (a text on every page has 1, one on a single page 0); importance of a branch combines its own
presentation with its children's importance, the less so the more styles it has.

Entropy alone can't tell an advert drawn at random from an article, so a node's features count too: over all pages of the
host, the share of its branch's letters in links, and the share whose element, class and id words speak against the
main text (nav, footer, form, an advert, or outside of the article that the page declares). Importance is that of the entropies
times what these shares leave. Branches whose nodes are all below THRESHOLD are removed from the host's pages, all other
nodes' text is kept, whatever a single page's words say. Only nodes of under MIN_PAGES distinct pages, of which a tree says
nothing, are judged by the page itself: its declared article, or where it declares none, all that isn't noise by element
or words. Class and id words and forms only hint: they don't count on html, body, main and article, on branches around at
least half of the declared articles' text, and on branches with more than half of the page's text.

Pages of a host with the same blocks are one page of its tree, so copies aren't taken for decoration.

The tree is made of counts per (host, node, style or text), so a host with a third of all pages is only a few larger
counts; its judged nodes meet the pages under a salt.

Defined results: null html is the empty page with text ''; a null url is the host ''; rows that repeat are pages of their
own; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import html
import math
import re
import zlib
from collections.abc import Iterator
from functools import lru_cache

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table, written
from .urls import host_of

TAG = re.compile(r"<!--.*?(?:-->|\Z)|<(/?)([A-Za-z][^\s/>]*)((?:[^>\"']+|\"[^\"]*\"|'[^']*')*+)>|<(/?)([A-Za-z][^\s/>]*)[^>]*>|<[!?][^>]*>", re.S)
HINT = re.compile(r"(?:^|\s)(class|id|role|hidden|aria-hidden|style)\s*(?:=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?", re.I)
#: Elements whose content is raw text or no text at all (fixed values).
RAW = frozenset("script style textarea title noscript template iframe svg math object select option canvas audio video head".split())
BLOCKS = frozenset(
    "html head body article section main aside nav header footer div p h1 h2 h3 h4 h5 h6 ul ol li dl dt dd table thead tbody tfoot tr td th caption "
    "blockquote pre figure figcaption form fieldset address details summary hr center dialog menu hgroup search".split()
)
VOID = frozenset("br hr img input meta link area base col embed source track wbr".split())
NOISE = frozenset("nav footer aside menu dialog search fieldset button".split())
#: On these no class word counts.
ROOTS = frozenset(("html", "body", "main", "article"))
NOISE_WORDS = frozenset(
    "ad ads advert adverts advertisement advertising sponsor sponsored promo promotion banner sidebar menu nav navbar navigation breadcrumb breadcrumbs footer masthead "
    "cookie cookies consent gdpr notice popup modal overlay newsletter subscribe signup login share sharing social comment comments disqus respond replies related recommended "
    "pagination pager toolbar widget widgets copyright skip".split()
)
HEADINGS = frozenset(("h1", "h2", "h3", "h4", "h5", "h6", "hgroup"))
#: What an opening element ends implicitly.
P_ENDERS = BLOCKS - {"html", "head", "body"}
SIBLINGS = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
KEEP, NEUTRAL, DROP = 1, 0, -1
DECAY, THRESHOLD, MIN_PAGES, SALTS = 0.9, 0.2, 8, 16
#: What a branch all of links loses of its importance; one that is noise by its words loses all.
LINK_LOSS = 0.5
#: The table of judged nodes is broadcast only where it has at most so many.
BROADCAST_NODES = 200_000
SHAPES = "host string, node long, parent long, style long, text long, n long, linked long, against long"
Block = tuple[int, int, str, int]


@lru_cache(100_000)
def _hash(s: str) -> int:
    raw = s.encode("utf-8", "surrogatepass")
    return (zlib.crc32(raw) << 31) ^ zlib.adler32(raw[::-1]) ^ (len(raw) << 20)


@lru_cache(64)
def _end_of(name: str) -> re.Pattern:
    return re.compile(rf"</{re.escape(name)}\b[^>]*>", re.I)


class Element:
    """`hard` and `soft`: noise by what the element is, and by its words only; `head`, `soft_head`: an article's own header
    likewise. `declared` is the outermost article around it, `n` the text of its branch, `articles` that of articles in it."""

    __slots__ = ("articles", "children", "declared", "hard", "head", "in_header", "n", "node", "noise", "path", "soft", "soft_head", "tag", "up")

    def __init__(self, tag: str, path: str, up: "Element | None", hard: bool = False, soft: bool = False, head: bool = False, soft_head: bool = False, main: bool = False):
        self.tag, self.path, self.up, self.soft, self.head, self.soft_head = tag, path, up, soft, head, soft_head
        self.hard = hard or (up is not None and up.hard)
        self.declared = (up.declared if up else None) or (self if main else None)
        self.node, self.children, self.n, self.articles, self.noise, self.in_header = _hash(path), [], 0, 0, False, False


def _roles(elements: list[Element], held: list[tuple[Element, str, int]]) -> None:
    """Sets `noise` and `in_header` of a page's elements (parents first) by the text that each branch holds."""
    total = articles = 0
    for e, text, _ in held:
        if e.hard:
            continue
        n, at, around = len(text), e, False
        total += n
        articles += n if e.declared else 0
        while at is not None:
            at.n += n
            around = around or at is e.declared
            at.articles += n if around else 0
            at = at.up
    for e in elements:
        counts = not (e.tag in ROOTS or 2 * e.n > total or (e.articles and 2 * e.articles >= articles))
        e.noise = e.hard or e.up.noise or (e.soft and counts)
        e.in_header = e.up.in_header or e.head or (e.soft_head and counts)


def _hints(attrs: str) -> tuple[set[str], str, bool]:
    """Words of class, id and role, the name that the path shows, and whether the element is hidden."""
    words: set[str] = set()
    shown, shut = "", False
    for m in HINT.finditer(attrs):
        key, value = m[1].lower(), (m[2] or m[3] or m[4] or "").lower()
        if key in ("class", "id", "role"):
            found = [w for w in re.split(r"[\s_\-]+", value) if w]
            words.update(found)
            if key == "class":
                shown = "." + ".".join(sorted(value.split()))
        elif key == "hidden" or key == "aria-hidden" and value == "true" or key == "style" and re.search(r"display\s*:\s*none", value):
            shut = True
    return words, shown, shut


def page_blocks(source: str) -> tuple[list[Block], list[tuple[int, int, int]]]:
    """((node, role, text, letters in links) of the blocks in page order, (node, parent, style) of the element nodes) of a page."""
    root = Element("", "", None)
    stack, elements, held, shapes, text = [root], [], [], [], []
    in_link, linked = False, 0

    def push(e: Element) -> None:
        stack.append(e)
        elements.append(e)

    def flush() -> None:
        nonlocal linked
        if text:
            joined = " ".join((html.unescape(t) if "&" in (t := "".join(text)) else t).split())
            text.clear()
            if joined:
                e = stack[-1]
                held.append((e, joined, min(linked, len(joined))))
                e.children.append("#")
            linked = 0

    def close() -> None:
        e = stack.pop()
        shapes.append((e.node, stack[-1].node, _hash(" ".join(e.children))))

    at, n = 0, len(source)
    while at < n:
        m = TAG.search(source, at)
        if m is None:
            text.append(source[at:])
            break
        if m.start() > at:
            text.append(source[at : m.start()])
            linked += m.start() - at if in_link else 0
        at = m.end()
        name = m[2] or m[5]
        if name is None:
            continue
        name, closing = name.lower(), bool(m[1] or m[4])
        if name == "br":
            text.append(" ")
            continue
        if name in RAW and name != "head":
            if not closing and not (m[3] or "").endswith("/"):
                end = _end_of(name).search(source, at)
                at = end.end() if end else (n if name in ("script", "style") else at)
            continue
        if name not in BLOCKS:
            in_link = in_link if name != "a" else not closing
            if name == "button":
                flush()
                if not closing:
                    push(Element(name, f"{stack[-1].path}/{name}", stack[-1], True))
                elif any(e.tag == name for e in stack[1:]):
                    while stack[-1].tag != name:
                        close()
                    close()
            continue
        flush()
        if closing:
            if any(e.tag == name for e in stack[1:]):
                while stack[-1].tag != name:
                    close()
                close()
            continue
        if name in P_ENDERS and stack[-1].tag == "p":
            close()
        for tags in (SIBLINGS.get(name, ()),):
            while tags and stack[-1].tag in tags:
                close()
        if name in VOID:
            continue
        words, shown, shut = _hints(m[3] or "") if m[3] else (set(), "", False)
        above = stack[-1]
        main = name in ("article", "main") or bool(words & {"main", "article"})
        named = bool(words & {"header", "banner"})
        # A page's header is no article text; of an article's own header, headings are.
        hard = name in NOISE or name == "head" or shut or (name == "header" and not above.declared)
        soft = name == "form" or bool(words & NOISE_WORDS) or "hidden" in words or (named and not above.declared)
        above.children.append(name + shown)
        push(Element(name, f"{above.path}/{name}{shown}", above, hard, soft, name == "header" and above.declared is not None, named and above.declared is not None, main))
    flush()
    while len(stack) > 1:
        close()
    _roles(elements, held)
    return [(e.node, DROP if e.noise or (e.in_header and e.tag not in HEADINGS) else KEEP if e.declared else NEUTRAL, joined, links) for e, joined, links in held], shapes


def by_roles(blocks: list[Block]) -> list[bool]:
    """Whether each block is main text by its page alone: of the declared article, or of what isn't noise where none is declared."""
    least = KEEP if any(role == KEEP for _, role, _, _ in blocks) else NEUTRAL
    return [role >= least for _, role, _, _ in blocks]


def page_shapes(blocks: list[Block], shapes: list[tuple[int, int, int]]) -> list[tuple]:
    """What a page adds to its host's tree: (node, parent, style) once for each node, and for each of its texts the letters,
    those in links and those that the page's words speak against."""
    styles: dict[tuple[int, int], list[int]] = {}
    for node, parent, style in shapes:
        styles.setdefault((node, parent), []).append(style)
    out = [(node, parent, _hash(" ".join(map(str, sorted(s)))), None, 0, 0, 0) for (node, parent), s in styles.items()]
    texts: dict[tuple[int, int], list[int]] = {}
    for (node, _, text, linked), main in zip(blocks, by_roles(blocks), strict=True):
        sums = texts.setdefault((node, _hash(text)), [0, 0, 0])
        sums[0] += len(text)
        sums[1] += linked
        sums[2] += 0 if main else len(text)
    return out + [(node, None, None, text, *sums) for (node, text), sums in texts.items()]


def tree_rows(pages: DataFrame) -> DataFrame:
    """Rows of SHAPES for pages (host, html); pages of a host with the same blocks are one."""
    names = [x.split()[0] for x in SHAPES.split(", ")][1:]
    shape = pa.list_(pa.struct([(x, pa.int64()) for x in names]))

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            digests, found = [], []
            for source in batch.column(1):
                blocks, shapes = page_blocks(source.as_py())
                digests.append(hashlib.blake2b(repr([(node, text) for node, _, text, _ in blocks]).encode("utf-8", "surrogatepass"), digest_size=16).digest())
                found.append([dict(zip(names, r, strict=True)) for r in page_shapes(blocks, shapes)])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(digests, pa.binary()), pa.array(found, shape)], names=["host", "digest", "rows"])

    fields = ", ".join(f"{x}: long" for x in names)
    once = pages.select("host", "html").mapInArrow(of, f"host string, digest binary, rows array<struct<{fields}>>").groupBy("host", "digest").agg(F.min("rows").alias("rows"))
    return once.select("host", F.explode("rows").alias("r")).select("host", "r.*")


def node_statistics(rows: DataFrame) -> DataFrame:
    """Per host and element node: pages, styles, presentation entropy (0 to 1), content importance (null: no text), and the
    letters of its own texts, those in links and those that words speak against."""
    sums = [F.sum(c).alias(c) for c in ("letters", "linked", "against")]
    counts = rows.withColumnRenamed("n", "letters").groupBy("host", "node", "style", "text").agg(F.count("*").alias("n"), F.min("parent").alias("parent"), *sums)
    # Entropy from sums: log m - (sum of n log n) / m.
    shape, text = F.col("style").isNotNull(), F.col("text").isNotNull()
    nodes = counts.groupBy("host", "node").agg(
        F.min("parent").alias("parent"), F.sum(F.when(shape, F.col("n"))).alias("pages"), F.count(F.when(shape, F.lit(1))).alias("styles"),
        F.sum(F.when(shape, F.col("n") * F.log("n"))).alias("nlogn"), F.count(F.when(text, F.lit(1))).alias("features"), F.sum(F.when(text, F.log("n"))).alias("logs"), *sums,
    )
    nodes = nodes.where("pages IS NOT NULL")
    log_m, one = F.log(F.greatest(F.col("pages"), F.lit(2))), F.col("pages") == 1
    presentation = F.when(one, F.lit(1.0)).otherwise(F.greatest(F.lit(0.0), (log_m - F.col("nlogn") / F.col("pages")) / log_m))
    content = F.when(F.col("features") == 0, F.lit(None)).when(one, F.lit(1.0)).otherwise(F.greatest(F.lit(0.0), 1 - F.col("logs") / F.col("features") / log_m))
    return nodes.select("host", "node", "parent", "pages", "styles", presentation.alias("presentation"), content.alias("content"), "letters", "linked", "against")


def judge_nodes(nodes: pd.DataFrame) -> tuple[dict[int, float], set[int], set[int]]:
    """(importance of each node, noisy nodes, kept nodes) of a host's tree; nodes of under MIN_PAGES pages are in neither set.

    A node is noisy when it and all nodes below it are under the threshold.
    """
    children: dict[int, list[int]] = {}
    rows = {r.node: r for r in nodes.itertuples()}
    for r in nodes.itertuples():
        if r.parent != r.node:
            children.setdefault(r.parent, []).append(r.node)
    importance: dict[int, float] = {}
    sums: dict[int, tuple[int, int, int]] = {}
    clean: dict[int, bool] = {}
    stack = [(n, False) for n in rows]
    while stack:
        node, ready = stack.pop()
        if node in importance:
            continue
        below = children.get(node, [])
        if not ready:
            stack.append((node, True))
            stack += [(c, False) for c in below if c not in importance]
            continue
        r = rows[node]
        parts = [importance.get(c, 1.0) for c in below]
        if r.content is not None and not math.isnan(r.content):
            parts.append(r.content)
        letters, linked, against = (sum(x) for x in zip((r.letters, r.linked, r.against), *(sums.get(c, (0, 0, 0)) for c in below), strict=True))
        sums[node] = (letters, linked, against)
        left = (1 - LINK_LOSS * linked / letters) * (1 - against / letters) if letters else 1.0
        keep = DECAY ** max(1, r.styles)
        importance[node] = left * ((1 - keep) * r.presentation + keep * (sum(parts) / len(parts) if parts else 0.0))
        clean[node] = r.pages >= MIN_PAGES and importance[node] < THRESHOLD and all(clean.get(c, False) for c in below)
    judged = {n for n, r in rows.items() if r.pages >= MIN_PAGES}
    noisy = {n for n, c in clean.items() if c}
    return importance, noisy, judged - noisy


def _judged(nodes: pd.DataFrame) -> pd.DataFrame:
    _, noisy, kept = judge_nodes(nodes)
    return pd.DataFrame({"host": [nodes.host.iloc[0]], "noisy": [sorted(noisy)], "kept": [sorted(kept)]})


def main_text(blocks: list[Block], noisy: frozenset | set = frozenset(), kept: frozenset | set = frozenset()) -> str:
    """The blocks that the host's tree keeps, and of the nodes that it doesn't judge those that are main text by their page."""
    return "\n\n".join(text for (node, _, text, _), main in zip(blocks, by_roles(blocks), strict=True) if node in kept or (main and node not in noisy))


def extract(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", tree: bool = True) -> DataFrame:
    """page_id, url, text, n_chars of every page. Pages are parsed for the tree and again for their text, so no text is moved.

    `tree` off leaves every page to its own words, to measure what the tree does.
    """
    rows = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).cast("string").alias("url"), host_of(F.col(url_col)).alias("host"), F.coalesce(F.col(html_col), F.lit("")).alias("html"))
    judged = node_statistics(tree_rows(rows if tree else rows.limit(0))).groupBy("host").applyInPandas(_judged, "host string, noisy array<long>, kept array<long>").where("size(noisy) + size(kept) > 0")
    judged = written(judged, "judged-nodes")
    if (judged.agg(F.sum(F.size("noisy") + F.size("kept"))).first()[0] or 0) <= BROADCAST_NODES:
        held = rows.join(F.broadcast(judged), "host", "left")
    else:
        spread = judged.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        held = rows.withColumn("salt", F.pmod(F.xxhash64("page_id", "url"), F.lit(SALTS)).cast("int")).join(spread, ["host", "salt"], "left")

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [main_text(page_blocks(source.as_py())[0], set(noisy.as_py() or ()), set(kept.as_py() or ())) for source, noisy, kept in zip(*batch.columns[2:], strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string())], names=["page_id", "url", "text"])

    out = held.select("page_id", "url", "html", "noisy", "kept").mapInArrow(of, "page_id long, url string, text string")
    return out.withColumn("n_chars", F.char_length("text").cast("long"))


def op10_site_style_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages"))
