"""Main text of pages by templates deduced from equivalence classes of tokens.

A token is a tag or a text where it stands (its path of tags, classes and ids).  Tokens of
one host's pages that occur equally often on each page form an equivalence class; classes
that are large and frequent enough are valid, and nest into the host's template: a token belongs to it
if the tag around it does.  The template's tags part a page into slots, its texts are
boilerplate.

The article's slot is the innermost tag of the template that stands once on a page and encloses
more than half of the text of all the host's pages; a marked one (article, main) wins over those inside it.
What the slot holds on a page remains, without texts of valid classes, whatever tag is around
them.  Marks alone decide only for pages without that tag, and for hosts of a few pages.

Occurrence vectors are never gathered: each is folded into two sums of prints by an aggregate
that combines before the shuffle, so a host may have any share of the pages.
"""

from __future__ import annotations

import html
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ship, workspace, written

#: A template class: on this share of the host's pages at least, which must be so many, with so many tokens.
SUPPORT, LEAST_PAGES, LEAST_TOKENS = 0.5, 4, 4
#: Template rows that a join may broadcast (about 100 bytes each); above, it shuffles.
BROADCAST_TOKENS = 200_000

# HTML's elements by kind.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
BLOCK = frozenset("address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form frameset h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol optgroup option p pre search section summary table tbody td tfoot th thead title tr ul".split())
RAW = "script style template noscript textarea title iframe object svg math canvas audio video select button noembed noframes xmp"
DROPPED = frozenset(RAW.split()) | frozenset("head nav footer aside form menu dialog fieldset label input datalist search".split())
CLOSES_P = BLOCK - {"body", "html"}
#: Tags that may hold an article; texts stand in the others.
BOXES = frozenset("html body div main article section center table tbody tr td".split())
#: Class and id names of elements that are no part of the article around them: a whole name, and never on paragraphs, headings and the like.
NAMES = frozenset("ad ads advert adverts advertisement sponsored sponsor promo banner notice cookie-notice cookie-banner alert popup newsletter subscribe related related-posts share social sidebar breadcrumb breadcrumbs comment comments comment-list replies respond disqus_thread pagination".split())
NAMED = BOXES | frozenset("aside ul ol dl figure fieldset p".split()) - {"p"}
#: Parts of names that tell menus and the like where neither a template nor a mark tells the article.
HINTS = re.compile(r"(?:^|[\s_-])(?:ads?|advert\w*|sponsor\w*|promo\w*|banner\w*|nav\w*|menu\w*|breadcrumb\w*|side-?bar\w*|foot(?:er)?|masthead|header|top-?bar|comment\w*|notice\w*|cookie\w*|popup\w*|social\w*|related\w*|newsletter\w*|copyright|pagination)(?=$|[\s_-])", re.I)
ROLES = frozenset("navigation banner contentinfo complementary search form menu menubar toolbar dialog alert alertdialog".split())
_MARKUP = re.compile(
    r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)"
    r"|<(?P<raw>" + "|".join(w for w in RAW.split() if w not in ("select", "button", "object", "audio", "video", "canvas")) + r")(?P<rawattrs>(?:\s[^>]*)?)>.*?(?:</(?P=raw)\s*>|\Z)"
    r"|<(?P<end>/?)(?P<tag>[a-zA-Z][^\s/>]*)(?P<attrs>(?:[^>\"']|\"[^\"]*\"|'[^']*')*)(?:>|\Z)",
    re.S | re.I,
)
_ATTR = re.compile(r"""(class|id|role|itemprop|hidden|aria-hidden|style)\s*(?:=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+)))?""", re.I)
_SPACE = re.compile(r"\s+")


@dataclass(slots=True)
class Node:
    tag: str
    path: int
    dropped: bool
    hinted: bool
    article: bool


@dataclass(slots=True)
class Block:
    text: str
    path: int
    dropped: bool
    hinted: bool
    article: bool
    chain: tuple[int, ...]  # the tags around it, from the outermost


@dataclass(slots=True)
class Tag:
    around: int  # the tag token around it (0: none)
    depth: int
    marked: bool
    box: bool


def _path(parent: int, label: str) -> int:
    return xxhash.xxh3_64_intdigest(label.encode("utf-8", "surrogatepass"), parent & (2**64 - 1))


def parse(page: str) -> tuple[list[Block], list[int], dict[int, Tag]]:
    """The page's text blocks in order, its tag tokens (paths) in order, and what is known of each."""
    blocks: list[Block] = []
    tags: list[int] = []
    kinds: dict[int, Tag] = {}
    stack = [Node("", 0, False, False, False)]
    words: list[str] = []

    def flush() -> None:
        if words:
            text = _SPACE.sub(" ", html.unescape("".join(words))).strip()
            words.clear()
            if text:
                top = next((n for n in reversed(stack) if n.tag in BLOCK or not n.tag), stack[0])
                top = stack[-1] if stack[-1].dropped else top
                blocks.append(Block(text, top.path, top.dropped, top.hinted, top.article, tuple(n.path for n in stack[1:])))

    at = 0
    for m in _MARKUP.finditer(page):
        if m.start() > at:
            words.append(page[at : m.start()])
        at = m.end()
        tag = (m["tag"] or "").lower()
        if not tag:
            if m[0].startswith("<![CDATA["):
                words.append(m[0][9:-3].replace("&", "&amp;"))
            continue
        if tag == "br":
            words.append(" ")
            continue
        if m["end"]:
            if tag in BLOCK or any(n.dropped for n in stack[-1:]):
                depth = next((k for k in range(len(stack) - 1, 0, -1) if stack[k].tag == tag), 0)
                if depth:
                    flush()
                    del stack[depth:]
            else:
                depth = next((k for k in range(len(stack) - 1, 0, -1) if stack[k].tag == tag or stack[k].tag in BLOCK), 0)
                if depth and stack[depth].tag == tag:
                    del stack[depth:]
            continue
        if tag in BLOCK:
            flush()
            if tag in CLOSES_P:
                depth = next((k for k in range(len(stack) - 1, 0, -1) if stack[k].tag in BLOCK), 0)
                if depth and (stack[depth].tag == "p" or stack[depth].tag == tag and tag in ("li", "dt", "dd", "tr", "td", "th", "option")):
                    del stack[depth:]
        if tag in VOID:
            continue
        up, attrs = stack[-1], m["attrs"] or ""
        named = {a.lower(): (x or y or z or "") for a, x, y, z in _ATTR.findall(attrs)} if attrs else {}
        label = f"{tag}.{named.get('class', '')}#{named.get('id', '')}" if named else tag
        marked = tag in ("article", "main") or named.get("role") in ("main", "article") or "articlebody" in named.get("itemprop", "").lower()
        dropped = up.dropped or tag in DROPPED or (tag == "header" and not up.article)
        hinted = up.hinted
        if named and not marked and tag not in ("html", "body"):
            names = f"{named.get('class', '')} {named.get('id', '')}"
            hidden = "hidden" in named or named.get("aria-hidden") == "true" or "display:none" in named.get("style", "").replace(" ", "").lower()
            dropped = dropped or hidden or named.get("role") in ROLES or (tag in NAMED and not NAMES.isdisjoint(names.lower().split()))
            hinted = hinted or (tag in NAMED and bool(HINTS.search(names)))
        node = Node(tag, _path(up.path, label), dropped, hinted, up.article or marked)
        if tag in BLOCK or node.dropped:
            tags.append(node.path)
            if node.path not in kinds:
                kinds[node.path] = Tag(next((n.path for n in reversed(stack) if n.path in kinds), 0), len(stack), marked, tag in BOXES and not dropped)
        if not attrs.rstrip().endswith("/") or tag in BLOCK:
            stack.append(node)
    if at < len(page):
        words.append(page[at:])
    flush()
    return blocks, tags, kinds


def _text_token(b: Block) -> int:
    return _path(b.path, "=" + b.text)


def _signed(x: int) -> int:
    return x - 2**64 if x >= 2**63 else x


TOKENS = "host string, page_id long, token long, is_text boolean, times long, around long, depth int, marked boolean, box boolean, mass long"
_TYPES = (pa.string(), pa.int64(), pa.int64(), pa.bool_(), pa.int64(), pa.int64(), pa.int32(), pa.bool_(), pa.bool_(), pa.int64())


def page_tokens(pages: DataFrame) -> DataFrame:
    """TOKENS for each token of each page: around is the tag token it stands in, mass the length of the text inside."""
    ship(pages.sparkSession)
    names = [f.split()[0] for f in TOKENS.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for some in (batch.slice(k, 256) for k in range(0, len(batch), 256)):
                rows: list[tuple] = []
                for host, page_id, page in zip(*(some.column(k).to_pylist() for k in range(3)), strict=True):
                    blocks, tags, kinds = parse(page or "")
                    mass: Counter = Counter()
                    for b in blocks:
                        for path in () if b.dropped else {*b.chain}:
                            mass[path] += len(b.text)
                    for token, n in Counter(tags).items():
                        t = kinds[token]
                        rows.append((host, page_id, _signed(token), False, n, _signed(t.around), t.depth, t.marked, t.box, mass[token]))
                    for (token, path), n in Counter((_text_token(b), b.path) for b in blocks).items():
                        rows.append((host, page_id, _signed(token), True, n, _signed(path) if path in kinds else 0, 0, False, False, 0))
                yield pa.record_batch([pa.array([r[k] for r in rows], t) for k, t in enumerate(_TYPES)], names=names)

    return pages.select("host", F.col("page_id").cast("long").alias("page_id"), "html").mapInArrow(run, TOKENS)


def templates(pages: DataFrame, support: float = SUPPORT) -> DataFrame:
    """host, main, lines: the tag token of the host's article (null if none), and the texts of its valid classes.

    A class is valid if it is large enough, holds a tag, and is on enough of the host's pages; of
    its tags those make up the template that stand in a tag of it, or in none.  Occurrence vectors are equal if
    both sums of their prints are; repeated rows change all alike.
    """
    prints = [F.sum(F.pmod(F.xxhash64(F.lit(k), "page_id", "times"), F.lit(1 << 31))).alias(f"vector_{k}") for k in (0, 1)]
    vectors = page_tokens(pages).groupBy("host", "token", "is_text", "around", "depth", "marked", "box").agg(F.count(F.lit(1)).alias("on"), F.sum("times").alias("times"), F.sum("mass").alias("mass"), *prints)
    hosts = pages.groupBy("host").agg(F.count(F.lit(1)).alias("pages")).where(F.col("pages") >= LEAST_PAGES)
    frequent = vectors.where(F.col("on") >= LEAST_PAGES).join(hosts, "host").where(F.col("on") >= support * F.col("pages"))
    member = F.struct("is_text", "token", "around", "depth", "marked", "mass", (F.col("box") & (F.col("times") == F.col("on"))).alias("once"))
    classes = frequent.groupBy("host", "vector_0", "vector_1", "on").agg(F.collect_list(member).alias("members"))
    valid = classes.where((F.size("members") >= LEAST_TOKENS) & F.exists("members", lambda m: ~m["is_text"]))
    found = valid.groupBy("host").agg(F.flatten(F.collect_list("members")).alias("members"))
    lines = F.transform(F.filter("members", lambda m: m["is_text"]), lambda m: m["token"])
    tags = F.array_append(F.transform(F.filter("members", lambda m: ~m["is_text"]), lambda m: m["token"]), F.lit(0).cast("long"))
    whole = F.array_max(F.transform("members", lambda m: m["mass"]))  # the outermost tag's
    nested = found.withColumn("tags", tags).withColumn("whole", whole).withColumn("holders", F.expr("filter(members, m -> m.once and 2 * m.mass > whole and array_contains(tags, m.around))"))
    # a marked tag first, the outermost of these; else the innermost
    best = F.expr("element_at(array_sort(transform(holders, m -> struct(not m.marked as plain, if(m.marked, m.depth, -m.depth) as place, m.token as token))), 1).token")
    return nested.select("host", F.when(F.size("holders") > 0, best).alias("main"), lines.alias("lines"))


def main_text(page: str, main: int | None = None, lines: frozenset[int] = frozenset()) -> str:
    """The article of a page, given its host's template (none for small hosts).

    The blocks inside the template's article tag remain; on a page without it, those of a marked article; without
    either, all that no name hints to be a menu or the like.  Menus, forms, notices and the like
    that stand inside go by tag, role or whole name.  The template's texts go too, unless they are more than half of what
    is there: then the page is a copy of others of the host and stays whole.
    """
    blocks = [b for b in parse(page)[0] if not b.dropped]
    body = [b for b in blocks if main is not None and main in map(_signed, b.chain)]
    body = body or [b for b in blocks if b.article] or [b for b in blocks if not b.hinted]
    own = [b for b in body if _signed(_text_token(b)) not in lines]
    body = own if 2 * sum(len(b.text) for b in own) >= sum(len(b.text) for b in body) else body
    return "\n".join(b.text for b in body)


def extract(pages: DataFrame, support: float = SUPPORT) -> DataFrame:
    """page_id, url, text, n_chars for every row of pages.

    Null and empty html give an empty text; a null url is a host of its own; repeated rows
    stay; an empty table gives no rows; other columns are not read.
    """
    spark = pages.sparkSession
    ship(spark)
    host = F.lower(F.regexp_extract(F.coalesce("url", F.lit("")), r"(?s)^.*?://([^/?#]*)", 1))
    kinds = dict(pages.dtypes)
    rows = pages.select("page_id", "url", "html", host.alias("host"))
    found = written(templates(rows, support), workspace(spark))
    tokens = found.agg(F.coalesce(F.sum(1 + F.size("lines")), F.lit(0)).alias("n")).first().n
    joined = rows.join(F.broadcast(found) if tokens <= BROADCAST_TOKENS else found, "host", "left")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict[str, tuple[int | None, frozenset]] = {}
        for batch in batches:
            for some in (batch.slice(k, 256) for k in range(0, len(batch), 256)):
                out = []
                for page, host_, k in zip(some.column(2).to_pylist(), some.column(3).to_pylist(), range(len(some)), strict=True):
                    if host_ not in known:
                        if len(known) > 10_000:
                            known.clear()
                        known[host_] = some.column(4)[k].as_py(), frozenset(some.column(5)[k].as_py() or ())
                    out.append(main_text(page or "", *known[host_]))
                yield pa.record_batch([some.column(0), some.column(1), pa.array(out, pa.string()), pa.array([len(t) for t in out], pa.int64())], names=["page_id", "url", "text", "n_chars"])

    return joined.select("page_id", "url", "html", "host", "main", "lines").mapInArrow(run, f"page_id {kinds['page_id']}, url string, text string, n_chars long")
