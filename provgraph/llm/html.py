"""Main text of web pages by a site style tree.

All pages of a host are merged into one tree: nodes are paths of structural elements, and
each node counts the presentations (sequences of child elements) and the contents it was
seen with, the host's own name apart. From these distributions follow two entropies; a node
where thousands of pages show a handful of contents is unimportant, one where every page
differs is important. Every node of the upper levels outside the main article is in the
tree, and inside it every branch whose class may name a part of it. The fewer pages of a
host show a branch, the more the tree over all hosts counts for it. Low-importance branches are removed
from every page.

Names of elements and classes are a prior: they move the importance that a branch needs
(WANTED). What surely names a menu, footer, side bar, form or advert needs more than a branch
can have; other such classes need much outside the article, and branches without them, or with them
inside it, little. Where the tree knows a
branch from too few pages, the prior decides alone. The article, and what holds it, is never
judged, and no class names the page, the main article or what holds it.

Counts are summed before any shuffle, so the pages of one large host never meet in a task,
and pages themselves are not shuffled unless the list of judged branches is too long to
broadcast.

Edge cases: a null or empty page has the empty text; unclosed and unknown tags, stray quotes and
missing ends are tolerated; a very long page is turned over alone; repeated rows count once each;
an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

import html as references
import re
from functools import lru_cache
from typing import NamedTuple

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import map_texts, small, stored

_TAG = re.compile(
    r"<!--.*?(?:-->|\Z)|<(script|style|noscript|template|textarea|svg|iframe|title|select|button)\b.*?(?:</\1\s*>|\Z)"
    r"|<(/?)([a-zA-Z][a-zA-Z0-9-]*)((?:=\s*(?:\"[^\"]*\"|'[^']*')|=|[^>=]+)*+)>|<[!?][^>]*>",
    re.DOTALL | re.IGNORECASE,
)
_CLASS = re.compile(r"""\b(?:class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]+))""", re.IGNORECASE)

#: Elements that end a block of text; of those, the ones that end by themselves;
#: elements and class words that name what is not the article.
BLOCKS = frozenset("address article aside blockquote body caption center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split())
_SELF_ENDING = {"p": {"p"}, "li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "td": {"td", "th"}, "th": {"td", "th"}, "tr": {"tr", "td", "th"}}
ASIDE_TAGS = frozenset("nav footer aside form menu head dialog fieldset".split())
ASIDE_WORDS = frozenset(
    "ad ads advert adverts advertisement banner sponsor sponsored promo promotion cookie cookies consent notice notices alert popup modal overlay sidebar side menu nav navbar navigation breadcrumb breadcrumbs pagination pager footer header masthead topbar comment comments disqus replies respond share sharing social related recommended newsletter subscribe signup login search widget copyright legal disclaimer toolbar skip".split()
)
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
#: Tags that never hold the main article; classes that name no part of an article even inside one.
HARD_TAGS = ASIDE_TAGS - {"form", "fieldset"}
SURE_CLASSES = frozenset("ad ads advert adverts advertisement banner sponsor sponsored cookie cookies comment comments disqus replies respond".split())
#: Levels of the tree below the body, and the pages that a node needs to be judged.
DEPTH, LEAST_PAGES = 3, 20
#: As many pages of a host as weigh what all hosts show.
BACK_OFF = 100
#: Priors, the importance that a branch of each needs to stay, and whether it stays where the tree does not know
#: it: without a name, perhaps and surely named as not the article, perhaps named but inside the article.
PLAIN, PERHAPS, SURE, PART = range(4)
WANTED, STAYS = (0.3, 0.8, 1.01, 0.3), (True, False, False, True)
#: The most (host, branch) pairs that are broadcast.
BROADCAST_BRANCHES = 200_000


class Element:
    __slots__ = ("label", "tag", "named", "holders", "size")

    def __init__(self, label: str, tag: str, named: int, holders: list[Element]):
        self.label, self.tag, self.named, self.holders, self.size = label, tag, named, holders, 0


class Block(NamedTuple):
    """A block of text, the labels of the elements around it below the body, and the nodes it is judged by:
    (depth, prior), the prior being how far names tell it is not the article."""

    path: tuple[str, ...]
    judged: tuple[tuple[int, int], ...]
    text: str


@lru_cache(maxsize=20_000)
def _element(tag: str, attributes: str) -> tuple[str, int]:
    """Label in the tree; how far the class tells it is not part of the article."""
    words = [next(filter(None, m.groups()), "").lower() for m in _CLASS.finditer(attributes)]
    label = ".".join([tag, *(re.sub("[0-9]{3,}", "9", w) for w in words)])
    named = {x for w in words for x in re.split(r"[^a-z]+", w)}
    sure = any(x in SURE_CLASSES for w in words for x in w.split())
    return label, SURE if sure else PERHAPS if named & ASIDE_WORDS else PLAIN


def _unnamed(elements: list[Element], whole: int) -> set[int]:
    """Elements whose class does not count: the main article and what holds it; on a page without an
    article, what holds more than half of the text."""
    articles = [e for e in elements if e.tag in ("article", "main")]
    if not articles:
        return {id(e) for e in elements if 2 * e.size > whole}
    most = max(articles, key=lambda e: e.size)
    return {id(e) for e in (most, *most.holders)}


def _judged(stack: list[Element], unnamed: set[int], article: bool) -> tuple[tuple[int, int], ...]:
    """Depths of the nodes that decide on a block, with their priors. Outside an article these are the upper
    levels and all named elements; inside one, elements that names count for. What holds the article is
    judged by its tag alone; so is what holds most of the text of a page without one, unless the tree knows better."""
    out, inside, depth = [], False, 0
    for e in stack:
        depth += e.tag not in ("html", "body")
        nested, inside = inside, inside or e.tag in ("article", "main")
        free = id(e) in unnamed or e.tag in ("html", "body", "main") or e.tag == "article" and not nested
        prior = SURE if e.tag in (HARD_TAGS if free else ASIDE_TAGS) or e.tag == "header" and not nested and not free else PLAIN if free or e.tag == "header" else PART if nested and e.named == PERHAPS else e.named
        if prior != PLAIN or not (free and article) and not inside and depth <= DEPTH and e.tag not in ("html", "body"):
            out.append((depth, prior))
    if inside:  # what stands above the article is judged by surely naming tags alone
        top = next(k for k, e in enumerate(stack) if e.tag in ("article", "main"))
        above = sum(e.tag not in ("html", "body") for e in stack[:top])
        out = [(d, p) for d, p in out if d > above or p == SURE]
    return tuple(out)


def blocks(page: str | None) -> list[Block]:
    """The blocks of a page in its order."""
    out, stack, held, at, elements, whole = [], [], [], 0, [], 0
    page, hidden = page or "", None  # hidden: tag and number of the open inline elements whose text is no part of it

    def flush() -> None:
        nonlocal whole
        if held:
            text = " ".join(references.unescape("".join(held)).split())
            held.clear()
            if text:
                out.append((tuple(stack), text))
                if not any(e.tag in HARD_TAGS for e in stack):
                    whole += len(text)
                    for e in stack:
                        e.size += len(text)

    for m in _TAG.finditer(page):
        if m.start() > at and hidden is None:
            held.append(page[at : m.start()])
        at = m.end()
        tag = m[3]
        if tag is None:
            continue
        tag = tag.lower()
        if tag == "br":
            held.append(" ")
            continue
        if tag not in BLOCKS:
            if hidden is not None and tag == hidden[0]:
                hidden = (tag, hidden[1] + (-1 if m[2] else 1)) if hidden[1] > 1 or not m[2] else None
            elif hidden is None and m[4] and not m[2] and tag not in _VOID and not m[4].endswith("/") and _element(tag, m[4])[1] == SURE:
                hidden = (tag, 1)
            continue
        flush()
        hidden = None  # an inline element ends with its block
        if m[2]:
            for k in range(len(stack) - 1, -1, -1):
                if stack[k].tag == tag:
                    del stack[k:]
                    break
        elif tag != "hr" and not m[4].endswith("/"):
            while stack and stack[-1].tag in _SELF_ENDING.get(tag, ()):
                stack.pop()
            label, named = _element(tag, m[4])
            stack.append(Element(label, tag, named, stack[:] if tag in ("article", "main") else []))
            elements.append(stack[-1])
    if at < len(page) and hidden is None:
        held.append(page[at:])
    flush()
    unnamed, article, known, found = _unnamed(elements, whole), any(e.tag in ("article", "main") for e in elements), {}, []
    for holders, text in out:
        key = tuple(map(id, holders))
        if key not in known:
            known[key] = tuple(e.label for e in holders if e.tag not in ("html", "body")), _judged(holders, unnamed, article)
        found.append(Block(*known[key], text))
    return found


def host_of(url: str | None) -> str:
    return re.split(r"[/?#]", (url or "").partition("://")[2], maxsplit=1)[0].lower()


def branch(path: tuple[str, ...]) -> int:
    return xxhash.xxh64_intdigest("/".join(path)) - (1 << 63)


def observations(pages: DataFrame) -> DataFrame:
    """host, branch, prior, content, style: one row for each page and node that is judged."""

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        rows = []
        for url, page in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            nodes: dict[tuple, tuple[list, list]] = {}
            host = host_of(url)
            for path, judged, text in blocks(page):
                for depth, prior in judged:
                    texts, children = nodes.setdefault((path[:depth], prior), ([], []))
                    texts.append(text.replace(host, "*") if host else text)
                    children.append(path[depth] if depth < len(path) else "")
            rows += [(host, branch(p), prior, xxhash.xxh64_intdigest("\n".join(t)) - (1 << 63), xxhash.xxh64_intdigest("/".join(c)) - (1 << 63)) for (p, prior), (t, c) in nodes.items()]
        kinds, names = (pa.string(), pa.int64(), pa.int32(), pa.int64(), pa.int64()), ["host", "branch", "prior", "content", "style"]
        columns = zip(*rows, strict=True) if rows else ([],) * 5
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=names)

    return map_texts(pages.select("url", F.col("html").alias("text")), run, "host string, branch long, prior int, content long, style long")


def importance(seen: DataFrame, *keys: str) -> DataFrame:
    """pages and importance of the nodes named by ``keys``: the effective number of contents
    (the exponential of their entropy) and of presentations, as shares of the pages."""

    def share(what: str) -> DataFrame:
        counted = seen.groupBy(*keys, what).agg(F.count(F.lit(1)).alias("c"))
        total = counted.groupBy(*keys).agg(F.sum("c").alias("n"), F.sum(F.col("c") * F.log("c")).alias("s"))
        return total.select(*keys, F.col("n").alias("pages"), (F.exp(F.log("n") - F.col("s") / F.col("n")) / F.col("n")).alias(what))

    both = share("content").join(share("style").drop("pages"), [*keys])
    return both.select(*keys, "pages", (F.lit(0.9) * F.col("content") + F.lit(0.1) * F.col("style")).alias("importance"))


def judged_branches(pages: DataFrame) -> DataFrame:
    """host, branch, stays: branches (with their prior mixed in) that the tree knows from enough pages, of the host or
    else of all hosts. Few pages of a host always look different, so a branch that seems important there
    is drawn towards what all hosts show; one that repeats itself on the host is not."""
    seen = stored(observations(pages), "style-tree")
    own = importance(seen, "host", "branch", "prior")
    everywhere = importance(seen, "branch", "prior").where(F.col("pages") >= LEAST_PAGES).select("branch", "prior", F.col("importance").alias("common"))
    everywhere = stored(everywhere, "importance", thin=16)
    both = own.join(F.broadcast(everywhere) if small(everywhere, BROADCAST_BRANCHES) else everywhere, ["branch", "prior"])
    drawn = (F.col("pages") * F.col("importance") + F.lit(BACK_OFF) * F.col("common")) / (F.col("pages") + BACK_OFF)
    value = F.when(F.col("pages") >= LEAST_PAGES, F.least("importance", drawn)).otherwise(F.col("common"))
    wanted = F.element_at(F.array(*[F.lit(x) for x in WANTED]), F.col("prior") + 1)
    return both.select("host", F.col("branch").bitwiseXOR(F.col("prior").cast("long")).alias("branch"), (value >= wanted).alias("stays"))


def removed_branches(pages: DataFrame) -> DataFrame:
    """host, branches: what the tree removes from the pages of a host."""
    return judged_branches(pages).where("not stays").groupBy("host").agg(F.collect_set("branch").alias("branches"))


def main_text(page: str | None, tree: dict[int, bool] | None = None) -> str:
    """``tree``: whether a judged branch stays; for branches it does not know the prior decides."""
    out, tree = [], tree or {}
    for path, judged, text in blocks(page):
        if all(tree.get(branch(path[:depth]) ^ prior, STAYS[prior]) for depth, prior in judged):
            out.append(text)
    return "\n".join(out)


def extract(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars of every page."""
    found = stored(judged_branches(pages), "judged", thin=16)
    few = small(found, BROADCAST_BRANCHES)
    tree = found.groupBy("host").agg(F.map_from_entries(F.collect_list(F.struct("branch", "stays"))).alias("tree"))
    host = F.lower(F.regexp_extract(F.regexp_extract(F.coalesce("url", F.lit("")), r"^[\s\S]*?://([\s\S]*)$", 1), r"^([^/?#]*)", 1))
    rows = pages.select("page_id", "url", F.col("html").alias("text"), host.alias("host")).join(F.broadcast(tree) if few else tree, "host", "left").select("page_id", "url", "text", "tree")

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        texts, last, held = [], None, {}
        for page, entries in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
            if entries != last:
                last, held = entries, dict(entries or ())
            texts.append(main_text(page, held))
        return pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64())], names=["page_id", "url", "text", "n_chars"])

    return map_texts(rows, run, "page_id long, url string, text string, n_chars long")
