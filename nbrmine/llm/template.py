"""Main text of web pages by equivalence classes of template tokens.

A page is read as a sequence of tags and text blocks. Its tokens are the paths of its elements and the text blocks
with their paths. Over the pages of one host each token has an occurrence vector (how often it is in each page);
tokens with equal vectors form an equivalence class. A class is valid if it is large and frequent enough and its
tokens keep one order in all pages. The valid classes that are in nearly all pages are the template's frame; a valid
class of fewer pages nests in it if all of its places lie inside the frame. What the template doesn't hold are the
slots. The texts of the frame are fixed everywhere; those of nested classes (copies of an article on some pages of a
host make such classes too) are fixed outside the main elements of pages that have some.

The text of a page is that of the slots left, without menus, headers, footers, sidebars, notices, adverts, forms,
scripts, styles and reader comments. If those inside article or main elements hold half of the letters left or more,
they alone are taken. If the template leaves nothing, or of a page with such an element nothing but headings, the
template's own text counts as slots.

Vectors are never built: a token carries the exclusive or of a 128-bit hash of (page, count) over its pages, which
is equal for equal vectors and needs one aggregate, with partial sums on the map side. So a host may have any number
of pages.

Nulls: a null html counts as empty and gives an empty text; a null url or one without a host is a host of its own
(the empty one). Pages with equal url and id count as one page in the vectors, which has the tokens of
all of them. Empty tables give empty results. Columns named text or n_chars are replaced, others are kept.
"""

from __future__ import annotations

import hashlib
import html as references
import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import store_for, texts_of, with_arrow

#: Elements without an end tag, elements whose content is no markup, elements that start a block.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style noscript template textarea title iframe svg math select object xmp".split())
BLOCKS = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 "
    "head header hgroup hr html legend li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split()
)
#: Opening one of these ends an open paragraph; list items and cells end their likes.
ENDS_P = BLOCKS - {"html", "head", "body", "caption", "tbody", "td", "tfoot", "th", "thead", "tr"}
ENDS_LIKE = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",)}
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
#: Elements, roles and words of class or id that mark what is no article text.
ASIDE_TAGS = frozenset("nav footer aside form button dialog menu head label".split())
ASIDE_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar toolbar".split())
ASIDE_WORDS = frozenset(
    "ad ads advert adverts advertisement advertising adsbygoogle sponsor sponsored promo promotion banner cookie cookies consent gdpr notice notices alert popup "
    "modal overlay newsletter subscribe subscription signup login nav navbar navigation menu menubar breadcrumb breadcrumbs sidebar masthead topbar "
    "comment comments commentlist disqus respond reply replies related recommended share sharing social widget widgets toolbar pagination pager skip "
    "copyright disclaimer footer footnav search paywall".split()
)
MAIN_TAGS, MAIN_ROLES = frozenset(("article", "main")), frozenset(("main", "article"))

_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)>|<[!?][^>]*>|[^<]+|<", re.S)
_ATTRIBUTE = re.compile(r"([a-zA-Z_:][-\w:.]*)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?")
_WORD = re.compile(r"[a-z]+")
_SPACE = re.compile(r"\s+")

MAIN, ASIDE = 1, 2


def _look(tag: str, attributes: str) -> tuple[str, int]:
    """An element's name in paths, and its marks."""
    marks = MAIN if tag in MAIN_TAGS else ASIDE if tag in ASIDE_TAGS else 0
    if not attributes.strip():
        return tag, marks
    found = {m[1].lower(): m[2] or m[3] or m[4] or "" for m in _ATTRIBUTE.finditer(attributes)}
    name = " ".join((found.get("class", "") + " " + found.get("id", "")).lower().split())
    role = found.get("role", "").lower()
    if role in ASIDE_ROLES or "hidden" in found or found.get("aria-hidden", "").lower() == "true":
        marks |= ASIDE
    elif role in MAIN_ROLES or found.get("itemprop", "").lower() == "articlebody":
        marks |= MAIN
    if tag not in ("html", "body") and name and not ASIDE_WORDS.isdisjoint(_WORD.findall(name)):
        marks |= ASIDE
    return (f"{tag}.{found['class'].split()[0].lower()}" if found.get("class", "").strip() else tag), marks


class Block:
    """A text block: its path, text, whether it is inside a main element or an aside one, and the elements before its end."""

    __slots__ = ("aside", "at", "main", "path", "text")

    def __init__(self, path: str, text: str, main: bool, aside: bool, at: int):
        self.path, self.text, self.main, self.aside, self.at = path, text, main, aside, at


def parse(page: str) -> tuple[list[str], list[Block]]:
    """The paths of a page's elements, in order, and its text blocks."""
    stack: list[tuple[str, str, int]] = []  # tag, path, marks of it and what is around it
    paths: list[str] = []
    blocks: list[Block] = []
    pieces: list[str] = []
    where: tuple[str, int] = ("", 0)

    def flush():
        if pieces:
            text = _SPACE.sub(" ", references.unescape("".join(pieces))).strip()
            if text:
                path, marks = where
                blocks.append(Block(path, text, bool(marks & MAIN), bool(marks & ASIDE), len(paths)))
            pieces.clear()

    at, end = 0, len(page)
    while at < end:
        m = _TOKEN.match(page, at)
        at = m.end()
        tag = m[2]
        if tag is None:
            piece = m.group()
            if piece[0] != "<" or piece == "<":
                if not pieces:
                    block = next((s for s in reversed(stack) if s[0] in BLOCKS), None)
                    where = (block[1] if block else "", stack[-1][2] if stack else 0)
                    aside = stack[-1][2] & ASIDE if stack else 0
                elif stack and stack[-1][2] & ASIDE != where[1] & ASIDE:  # an aside inside a block is a block of its own
                    flush()
                    where = (stack[-1][1], stack[-1][2])
                elif not stack and where[1]:
                    flush()
                    where = ("", 0)
                pieces.append(piece)
            continue
        tag = tag.lower()
        if m[1]:
            if tag in BLOCKS:
                flush()
            for k in range(len(stack) - 1, -1, -1):
                if stack[k][0] == tag:
                    del stack[k:]
                    break
                if tag not in BLOCKS and stack[k][0] in BLOCKS:
                    break
            continue
        if tag == "br" or tag == "wbr" or tag == "hr":
            if tag == "br":
                pieces.append(" ") if pieces else None
            elif tag == "hr":
                flush()
            continue
        if tag in RAW:
            if not m[3].rstrip().endswith("/"):
                close = re.compile(rf"</{re.escape(tag)}\s*>", re.I).search(page, at)
                at = close.end() if close else end
            continue
        if tag in VOID:
            continue
        if tag in BLOCKS:
            flush()
        like = ENDS_LIKE.get(tag)
        if like or tag in ENDS_P:
            for k in range(len(stack) - 1, -1, -1):
                open_tag = stack[k][0]
                if (like and open_tag in like) or (tag in ENDS_P and open_tag == "p"):
                    del stack[k:]
                    break
                if open_tag in BLOCKS and open_tag != "p":
                    break
        name, marks = _look(tag, m[3])
        around = stack[-1][2] if stack else 0
        if tag == "header" and not around & MAIN:
            marks |= ASIDE
        path = f"{stack[-1][1]}/{name}" if stack else name
        if len(path) > 400:  # the hash stands for what is around, so that different paths stay different
            path = f"#{hashlib.blake2b(path.encode('utf-8', 'replace'), digest_size=12).hexdigest()}/{name}"
        if m[3].rstrip().endswith("/") and tag not in BLOCKS:
            continue
        stack.append((tag, path, marks | around))
        paths.append(path)
    flush()
    return paths, blocks


def _tokens(page: str) -> dict[str, tuple[int, int]]:
    """Each token's count and first place in the page's order."""
    paths, blocks = parse(page)
    places = [(k + 1, 0, t) for k, t in enumerate(paths)] + [(b.at, 1, f"{b.path}\n{b.text}") for b in blocks]
    found: dict[str, list[int]] = {}
    for k, (_, _, t) in enumerate(sorted(places, key=lambda x: x[:2])):
        if t in found:
            found[t][0] += 1
        else:
            found[t] = [1, k]
    return {t: (n, k) for t, (n, k) in found.items()}


def host_of(url) -> F.Column:
    return F.coalesce(F.lower(F.regexp_extract(url, r"^[a-zA-Z][a-zA-Z0-9+.-]*://(?:[^/@?#]*@)?([^/:?#]+)", 1)), F.lit(""))


#: A class needs so many tokens and so many pages; the frame is in this share of a host's pages at least.
LEAST_TOKENS, LEAST_PAGES, FRAME_SHARE = 3, 3, 0.9


def occurrences(pages: DataFrame, *, page_id: str = "page_id", url: str = "url", html: str = "html") -> DataFrame:
    """(host, token, is_text, support, v1, v2, lo, hi): tokens, the pages that have them, their vectors' fingerprints,
    and the least and greatest of their first places."""
    read = pages.select(host_of(F.col(url)).alias("host"), F.xxhash64(page_id, url).alias("_page"), F.col(html).alias("_html"))

    def work(batch):
        out = []
        for body in texts_of(batch, "_html"):
            out.append([{"t": t, "n": n, "k": k} for t, (n, k) in _tokens(body or "").items()])
        return [pa.array(out, pa.list_(pa.struct([("t", pa.string()), ("n", pa.int32()), ("k", pa.int32())])))]

    found = with_arrow(read, [("_html", "array<struct<t:string,n:int,k:int>>")], work)
    rows = found.select("host", "_page", F.explode("_html").alias("x")).select(
        "host", "_page", F.xxhash64("x.t").alias("token"), (F.instr("x.t", "\n") > 0).alias("is_text"), F.col("x.n").alias("n"), F.col("x.k").alias("k")
    )
    if read.groupBy("_page").count().where("count > 1").limit(1).count():  # equal rows would cancel each other
        rows = rows.groupBy("host", "_page", "token", "is_text").agg(F.max("n").alias("n"), F.min("k").alias("k"))
    return rows.groupBy("host", "token", "is_text").agg(
        F.count(F.lit(1)).alias("support"), F.bit_xor(F.xxhash64("_page", "n")).alias("v1"), F.bit_xor(F.xxhash64("n", "_page", F.lit(1))).alias("v2"),
        F.min("k").alias("lo"), F.max("k").alias("hi"),
    )


def classes(found: DataFrame) -> DataFrame:
    """(host, v1, v2, n_tokens, support, valid, frame, nested): the equivalence classes and their part in the template.

    The tokens of a class keep one order if their first places in the order of the least ones are also in the order of
    the greatest ones. They are all in one page, so a class is no larger than a page.
    """
    most = found.groupBy("host").agg(F.max("support").alias("most"))
    grouped = found.where(F.col("support") >= LEAST_PAGES).groupBy("host", "v1", "v2").agg(
        F.count(F.lit(1)).alias("n_tokens"), F.max("support").alias("support"), F.sort_array(F.collect_list(F.struct("lo", "hi"))).alias("places"),
        F.min("lo").alias("lo"), F.max("hi").alias("hi"),
    )
    turns = F.exists(F.sequence(F.lit(0), F.greatest(F.size("places") - 2, F.lit(0))), lambda i: F.get("places", i)["hi"] > F.get("places", i + 1)["hi"])
    grouped = grouped.withColumn("ordered", ~F.coalesce(turns, F.lit(False))).drop("places").join(most, "host")
    often = F.col("support") >= FRAME_SHARE * F.col("most")
    grouped = grouped.withColumn("valid", ((F.col("n_tokens") >= LEAST_TOKENS) | often) & F.col("ordered")).withColumn("frame", F.col("valid") & often)
    frame = grouped.where("frame").groupBy("host").agg(F.min("lo").alias("first"), F.max("hi").alias("last"))
    inside = F.col("valid") & ~F.col("frame") & (F.col("lo") >= F.col("first")) & (F.col("hi") <= F.col("last"))
    nested = F.coalesce(inside, F.lit(False))
    return grouped.join(frame, "host", "left").select("host", "v1", "v2", "n_tokens", "support", "valid", "frame", nested.alias("nested"))


def template(pages: DataFrame, **names) -> DataFrame:
    """(host, fixed, nested): the text tokens of the frame and of the classes nested in it; they are not slots."""
    found = store_for(pages)(occurrences(pages, **names).where(F.col("support") >= LEAST_PAGES), "tokens")
    good = classes(found).where("frame OR nested").select("host", "v1", "v2", "frame")
    texts = found.where("is_text").join(good, ["host", "v1", "v2"])
    of = lambda c: F.collect_set(F.when(c, F.col("token")))
    return texts.groupBy("host").agg(of(F.col("frame")).alias("fixed"), of(~F.col("frame")).alias("nested"))


#: Hosts whose templates are broadcast at most; beyond, pages and templates are joined by host.
SMALL_HOSTS = 20_000


def extract(pages: DataFrame, *, page_id: str = "page_id", url: str = "url", html: str = "html") -> DataFrame:
    """All columns but ``html``, with text and n_chars."""
    pages = pages.drop(*(c for c in ("text", "n_chars", "_fixed", "_nested", "_host", "_slots", "_left", "_main") if c in pages.columns))
    fixed = template(pages, page_id=page_id, url=url, html=html)
    fixed = store_for(pages)(fixed, "template")
    size = fixed.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.size("fixed") + F.size("nested")), F.lit(0))).first()
    hosts = fixed.select(F.col("host").alias("_host"), F.col("fixed").alias("_fixed"), F.col("nested").alias("_nested"))
    side = F.broadcast(hosts) if size[0] <= SMALL_HOSTS and size[1] <= 10 * SMALL_HOSTS else hosts
    joined = pages.join(side, host_of(F.col(url)) == F.col("_host"), "left").drop("_host")

    def work(batch):
        slots = []
        for body in texts_of(batch, html):
            blocks = [b for b in parse(body or "")[1] if not b.aside]
            slots.append([{"path": b.path, "text": b.text, "main": b.main, "heading": b.path.rsplit("/", 1)[-1].split(".", 1)[0] in HEADINGS} for b in blocks])
        return [pa.array(slots, pa.list_(pa.struct([("path", pa.string()), ("text", pa.string()), ("main", pa.bool_()), ("heading", pa.bool_())])))]

    read = with_arrow(joined, [("_slots", "array<struct<path:string,text:string,main:boolean,heading:boolean>>")], work)
    none = F.array().cast("array<bigint>")
    has_main = F.exists("_slots", lambda s: s["main"])
    held = lambda name, s: F.array_contains(F.coalesce(F.col(name), none), F.xxhash64(F.concat(s["path"], F.lit("\n"), s["text"])))
    left = F.filter("_slots", lambda s: ~(held("_fixed", s) | (has_main & ~s["main"] & held("_nested", s))))
    # if the template leaves nothing, or of a page with a main element headings only, it has taken the article itself
    enough = F.exists("_left", lambda s: ~s["heading"]) | (~has_main & (F.size("_left") > 0))
    length = lambda slots: F.aggregate(slots, F.lit(0).cast("long"), lambda n, s: n + F.char_length(s["text"]))
    chosen = read.withColumn("_left", left).withColumn("_left", F.when(enough, F.col("_left")).otherwise(F.col("_slots")))
    chosen = chosen.withColumn("_main", F.filter("_left", lambda s: s["main"]))
    best = F.when((F.size("_main") > 0) & (2 * length(F.col("_main")) >= length(F.col("_left"))), F.col("_main")).otherwise(F.col("_left"))
    kept = [c for c in pages.columns if c != html]
    return chosen.select(*kept, F.array_join(F.transform(best, lambda s: s["text"]), "\n\n").alias("text")).withColumn("n_chars", F.char_length("text").cast("long"))
