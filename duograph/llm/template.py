"""Main text of web pages through template deduction by equivalence classes.

A page's tokens are its open tags, qualified by the tags and classes round them.  Over the pages of one host a token has
an occurrence vector: how often each page has it.  Tokens with equal vectors form an equivalence class; vectors are
summed up as linear hashes over page keys, so a class is found by grouped sums, whatever the number of pages.  A class
is valid if its tokens come in one order on every page (the orders' hashes agree).  Classes nest by their tokens' paths,
and the template's regions are the places between their tokens.  The region for a host is that of a main-content element
of a valid class occurring once, if there is one, else the innermost valid region that holds all text that varies by page.
What remains inside the region, outside elements that are no article text, is extracted per page in blocks.

Null html and empty pages give an empty text; a null URL makes a host of its own; repeated rows are extracted row by
row.  Pages that lack their host's region use their own tokens alone.  Broken markup is read as browsers do: an end tag
without a start is ignored, an open inline tag ends nowhere, a bare ``<`` is text.  Extra columns are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from html import unescape

import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from duograph.llm.common import durable

#: Element names by role; fixed values of the markup language.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea noscript iframe svg math template noembed noframes xmp".split())
BLOCKS = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4"
    " h5 h6 header hgroup hr html legend li main menu nav ol p pre search section summary table tbody td tfoot th thead title tr ul".split()
)
LEAVES = frozenset("p h1 h2 h3 h4 h5 h6 li dt dd td th tr option caption figcaption legend summary pre".split())
MAIN = frozenset("article main".split())
NOT_TEXT = frozenset("head nav footer aside form menu dialog search button select option label fieldset title object audio video canvas".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
#: Words in class, id and role that mark what is no article text.
HINT = re.compile(
    r"(?:^|[\s_-])(?:ads?|adverts?|advertisement|advertising|sponsor(?:ed)?|promo(?:tion)?s?|banner|cookies?|consent|gdpr|notices?|popup|modal|overlay"
    r"|nav(?:bar|igation)?|menus?|breadcrumbs?|pagination|pager|sidebars?|side|aside|widgets?|related|recommended|share|sharing|social"
    r"|comments?|replies|reply|respond|disqus|discussion|footer|masthead|site-header|page-header|topbar|header|login|signup|newsletter|subscribe|search"
    r"|toolbar|alert|contentinfo|complementary)(?=$|[\s_-])",
    re.I,
)
PIECE = re.compile(r"<!--.*?(?:-->|\Z)|<[!?][^>]*>|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)>", re.S)
TAG_START = re.compile(r"</?[a-zA-Z!?]")
#: A tag whose quotes don't close ends at the next bracket.
BROKEN = re.compile(r"<(/?)([a-zA-Z][^\s/<>]*)([^<>]*)>")
#: Tags of a page that may search their closing quotes to the page's end; after that many all tags are read as broken
#: ones, which keeps reading linear in the page's length.
OPEN_ENDS = 16
MARK = re.compile(r"\b(class|id|role|hidden)\s*=?\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]*))", re.I)
WHITE = re.compile(r"\s+")
#: Hosts up to which the regions (some 100 bytes each) are sent to all executors.
BROADCAST_HOSTS = 200_000


def marks(attributes: str) -> str:
    return " ".join(a or b or c for k, a, b, c in MARK.findall(attributes) if k.lower() != "hidden") if attributes.strip() else ""


class Node:
    __slots__ = ("name", "path", "skip")

    def __init__(self, name: str, path: str, skip: bool):
        self.name, self.path, self.skip = name, path, skip


def blocks(html: str):
    """(path, skipped, text, opened, heading) of every block of text and every open container, in page order.

    opened is the token of a container that opens there, else empty.
    """
    stack = [Node("", "", False)]
    buffer: list[str] = []
    at, end = 0, len(html)

    def flush():
        if buffer:
            text = WHITE.sub(" ", unescape("".join(buffer))).strip()
            buffer.clear()
            if text:
                return text
        return ""

    heading, open_ends = False, 0
    while at < end:
        lt = html.find("<", at)
        if lt < 0:
            buffer.append(html[at:])
            break
        if lt > at:
            buffer.append(html[at:lt])
        m = PIECE.match(html, lt) if open_ends < OPEN_ENDS or html.startswith("<!--", lt) else None
        if m is None:
            open_ends += bool(TAG_START.match(html, lt))
            m = BROKEN.match(html, lt)
        if m is None:
            buffer.append("<")
            at = lt + 1
            continue
        at = m.end()
        name = (m[2] or "").lower()  # comments and declarations have none
        if not name:
            continue
        if name == "br":
            buffer.append(" ")
            continue
        if name in RAW and not m[1]:
            close = re.compile(rf"</{re.escape(name)}[\s/>]", re.I).search(html, at)
            if close:
                gt = html.find(">", close.start())
                at = end if gt < 0 else gt + 1
            else:
                at = end
            continue
        block, inside = name in BLOCKS, stack[-1]
        opens = not m[1] and name not in VOID
        hint = opens and bool(HINT.search(marks(m[3])))
        if not (block or hint or name in NOT_TEXT):
            if m[1] and any(n.name == name for n in stack[1:]) and stack[-1].name == name:
                text = flush()
                if text:
                    yield inside.path, inside.skip, text, "", heading
                stack.pop()
            continue
        text = flush()
        if text:
            yield inside.path, inside.skip, text, "", heading
        if name in HEADINGS:
            heading = opens
        if m[1]:
            for k in range(len(stack) - 1, 0, -1):
                if stack[k].name == name:
                    del stack[k:]
                    break
        elif opens and (name not in LEAVES or hint):
            around = {x.name for x in stack}
            skip = inside.skip or name in NOT_TEXT or hint and name not in ("html", "body", "article", "main") or name == "header" and not around & MAIN
            known = ".".join(sorted(set(marks(m[3]).split())))
            if len(known) > 60:  # long lists of classes stand by their digest
                known = xxhash.xxh3_128_hexdigest(known.encode("utf-8", "surrogatepass"))
            own = f"{inside.path}>{name}" + (f".{known}" if known else "")
            stack.append(Node(name, own, skip))
            yield own, skip, "", own, False
    text = flush()
    if text:
        yield stack[-1].path, stack[-1].skip, text, "", heading


def tokens(html: str) -> list[tuple[str, int, int, int, bool, int, int]]:
    """(path, times, characters inside, place of the first, main element, characters of its own, their digest) of a page's
    open containers that are no skipped ones; path is empty for text outside all of them."""
    times: dict[str, int] = {}
    inside: dict[str, int] = {}
    own: dict[str, list[str]] = {}
    for path, skip, text, opened, _ in blocks(html):
        if skip:
            continue
        if opened:
            times[opened] = times.get(opened, 0) + 1
            inside.setdefault(opened, 0)
        else:
            own.setdefault(path, []).append(text)
            parts = path.split(">")
            for k in range(2, len(parts) + 1):
                p = ">".join(parts[:k])
                if p in inside:
                    inside[p] += len(text)
    if "" in own:
        times[""], inside[""] = 1, sum(len(t) for x in own.values() for t in x)
    digest = lambda p: xxhash.xxh3_64_intdigest("\n".join(own.get(p, ())).encode("utf-8", "surrogatepass")) >> 1
    return [
        (p, times[p], inside[p], place, p.rsplit(">", 1)[-1].split(".")[0] in MAIN, sum(map(len, own.get(p, ()))), digest(p))
        for place, p in enumerate(times)
    ]


def extract(html: str, region: str) -> str:
    """Blocks of the region by two line breaks; a page without it falls back on its own tokens."""
    found = list(blocks(html))
    if region is None or not any(o == region for _, _, _, o, _ in found):
        region = own_region(html)
    # of an article's own header only its headings are text
    lead = lambda p: any(x.split(".")[0] == "header" for x in p[len(region) :].split(">"))
    inner = [t for p, skip, t, _, h in found if t and not skip and (p == region or p.startswith(region + ">")) and (h or not lead(p))]
    return "\n\n".join(inner)


def own_region(html: str) -> str:
    """The region by a single page's tokens."""
    have = tokens(html)
    total = sum(o for *_, o, _ in have)
    good = [(is_main, -p.count(">") if is_main else p.count(">"), c, p) for p, n, c, _, is_main, _, _ in have if n == 1 and (is_main and c or total and c == total)]
    return max(good)[3] if good else ""


def host_of() -> Column:
    return F.lower(F.coalesce(F.regexp_extract(F.col("url").cast("string"), r"^[a-zA-Z][a-zA-Z0-9+.-]*://([^/?#]*)", 1), F.lit("")))


def page_tokens(pages: DataFrame) -> DataFrame:
    """host, page key, path, times, chars, place, main, own, digest: one row for each page and distinct token."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(0, b.num_rows, 256):
                part = b.slice(i, 256)
                rows = [(h, k, *t) for h, k, x in zip(*(part.column(c).to_pylist() for c in range(3))) for t in tokens(x)]
                if rows:
                    kinds = [pa.string(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.int64(), pa.bool_(), pa.int64(), pa.int64()]
                    yield pa.record_batch([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], ["host", "page", "path", "times", "chars", "place", "main", "own", "digest"])

    keyed = pages.select(host_of().alias("host"), F.xxhash64("page_id", "url").alias("page"), F.coalesce(F.col("html").cast("string"), F.lit("")).alias("html"))
    return keyed.mapInArrow(run, "host string, page long, path string, times long, chars long, place long, main boolean, own long, digest long")


def classes(found: DataFrame) -> DataFrame:
    """Every token with its class: host, path, vector (hash of the occurrence vector), pages, most (largest entry),
    chars, main, own, low, high (digests of its own text), valid."""
    vector = F.sum((F.col("page") % F.lit(1 << 40)) * F.col("times")).alias("vector")
    by_token = durable(
        found.groupBy("host", "path").agg(
            vector, F.count("*").alias("pages"), F.max("times").alias("most"), F.sum("chars").alias("chars"), F.max("main").alias("main"), F.sum("own").alias("own"),
            F.min("digest").alias("low"), F.max("digest").alias("high"),
        )
    )
    # a class has one order if its tokens' sequence is the same on every page
    seen = found.select("host", "page", "path", "place").join(by_token.select("host", "path", "vector"), ["host", "path"])
    order = F.xxhash64(F.transform(F.array_sort(F.collect_list(F.struct("place", "path"))), lambda x: x["path"])).alias("order")
    per_page = seen.groupBy("page", "host", "vector").agg(order)
    by_class = per_page.groupBy("host", "vector").agg((F.min("order") == F.max("order")).alias("valid"))
    return by_token.join(by_class, ["host", "vector"])


def regions(pages: DataFrame) -> DataFrame:
    """host, region: the template's region with the main text."""
    found = classes(durable(page_tokens(pages)))
    # text varies by page if its place has several, or if one place of one page alone has it
    lone = found.where("pages = 1 and own > 0").groupBy("host", "low").agg(F.max("path").alias("path"), F.count("*").alias("places"))
    found = found.join(lone.where("places = 1").select("host", "path", F.lit(True).alias("lone")), ["host", "path"], "left")
    found = durable(found.withColumn("varied", F.when((F.col("low") < F.col("high")) | F.col("lone"), F.col("own")).otherwise(0)))
    whole = found.groupBy("host").agg(F.sum("own").alias("all_own"), F.sum("varied").alias("all_varied"), F.max("pages").alias("n"))
    around = F.transform(F.sequence(F.lit(1), F.size(F.split("path", ">"))), lambda k: F.array_join(F.slice(F.split("path", ">"), 1, k), ">"))
    held = found.where("own > 0").select("host", F.explode(around).alias("path"), "own", "varied").groupBy("host", "path").agg(
        F.sum("own").alias("held_own"), F.sum("varied").alias("held_varied")
    )
    # where all pages are alike, nothing tells the article from the frame, and all text counts
    holds_all = F.when(F.col("all_varied") > 0, F.col("held_varied") == F.col("all_varied")).otherwise(F.col("held_own") == F.col("all_own"))
    depth = F.size(F.split("path", ">"))
    fit = found.join(whole, "host").join(held, ["host", "path"]).where((F.col("most") == 1) & (2 * F.col("pages") >= F.col("n"))).where(
        F.when(F.col("main"), F.col("chars") > 0).otherwise(F.col("valid") & holds_all)
    )
    rank = F.struct("main", "valid", F.when(F.col("main"), -depth).otherwise(depth), "chars", "path")
    return fit.groupBy("host").agg(F.max_by("path", rank).alias("region"))


def main_text(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars for every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(0, b.num_rows, 128):
                part = b.slice(i, 128)
                texts = [extract(h, r) for h, r in zip(part.column(2).to_pylist(), part.column(3).to_pylist())]
                yield pa.record_batch([part.column(0), part.column(1), pa.array(texts, pa.string())], ["page_id", "url", "text"])

    own = pages.select("page_id", "url", F.coalesce(F.col("html").cast("string"), F.lit("")).alias("html"), host_of().alias("host"))
    known = durable(regions(pages))
    # one row for each host: broadcast while few hosts are counted, else joined by shuffles that can be split
    known = F.broadcast(known) if known.count() <= BROADCAST_HOSTS else known
    met = own.join(known, "host", "left").select("page_id", "url", "html", "region")
    kinds = dict(met.dtypes)
    out = met.mapInArrow(run, f"page_id {kinds['page_id']}, url {kinds['url']}, text string")
    return out.withColumn("n_chars", F.length("text").cast("long"))
