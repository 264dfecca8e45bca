"""Main text of web pages by equivalence-class template deduction.

A page is a sequence of tokens: its start tags and its text blocks, told apart by the path
of open elements above them. Over the distinct pages of one host each token has an
occurrence vector (how often it occurs on each page). Tokens with the same vector form an
equivalence class; a class is valid if it holds several tokens, covers nearly all pages
and, for a nested one, lies within one slot of the class around it. The largest class of
tokens that occur once a page is the root; the others nest in its slots by their
elements. Vectors are compared by sums of hashes, which partial aggregation combines, so a
host with a third of all pages needs no task of its own; equal pages of a host count once.

What is left between the root's tokens are the slots. Their text (without links and what the
template repeats) is summed over the host, and the main slots are those of the smallest
element of the root that holds nearly all of it; headings are never left outside. On
each page whose tokens follow the template's order the blocks in the main slots are
taken, less repeated texts. Element, role and class names are only a following
check on these blocks: an article or main element within the slots has precedence, and menus,
headers, footers, sidebars, notices, adverts, forms, scripts, styles and reader comments
are left out. Pages without a template or against its order have the whole page as
their slot, and the names alone decide. Text inside an article never counts as
template, as pages may share passages.

Defined cases: a null or empty html gives an empty text; a null url or one without
host gets no template; hosts with fewer than ``LEAST_PAGES`` distinct pages get none; broken
markup (unclosed elements, cut pages) is read as far as it goes; repeated rows are
extracted alike and change no template; extra columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import html as entities
import re
from collections.abc import Iterator
from itertools import groupby

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from xxhash import xxh64_intdigest

from latticework.llm.common import staged

LEAST_PAGES, LEAST_SHARE, LEAST_CLASS = 3, 0.9, 2
#: Share of an element's slot text that a smaller element must hold to take its place.
MAIN_SHARE = 0.9
#: A host with over this share of all pages is split; there are at most 1 / LARGE_SHARE such hosts.
LARGE_SHARE, SALTS = 0.005, 32
#: Repeated pages, and numbers in all templates, up to which a side is broadcast (some 30 MB).
BROADCAST_PAGES, BROADCAST_NUMBERS = 500_000, 2_000_000

# Element and name lists.
RAW = {"script", "style", "textarea", "title", "xmp", "iframe", "noembed", "noframes"}
VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "param", "source", "track", "wbr"}
LEFT_OUT = {"script", "style", "textarea", "title", "xmp", "iframe", "noembed", "noframes", "head", "nav", "footer", "aside", "form", "noscript", "template", "object", "svg", "math", "canvas", "audio", "video", "button", "select", "dialog", "menu", "header"}
INLINE = {"a", "abbr", "acronym", "b", "bdi", "bdo", "big", "cite", "code", "data", "del", "dfn", "em", "font", "i", "img", "ins", "kbd", "label", "mark", "q", "rp", "rt", "ruby", "s", "samp", "small", "span", "strike", "strong", "sub", "sup", "time", "tt", "u", "var", "wbr"}
ROLES = {"navigation", "banner", "contentinfo", "complementary", "search", "form", "dialog", "alert", "menu", "menubar"}
NAMES = {"ad", "ads", "advert", "adverts", "advertisement", "advertising", "sponsor", "sponsored", "promo", "sidebar", "menu", "nav", "navbar", "navigation", "breadcrumb", "breadcrumbs", "cookie", "cookies", "consent", "gdpr", "banner", "notice", "popup", "modal", "newsletter", "subscribe", "signup", "share", "sharing", "social", "related", "recommended", "comment", "comments", "disqus", "footer", "masthead", "widget", "toolbar", "pagination", "pager", "legal", "copyright"}
TEXT_LEVEL = {"p", "li", "dt", "dd", "td", "th", "tr", "pre", "blockquote", "figcaption", "caption", "address", "summary", "br", "hr"}
HEADINGS = {"h1", "h2", "h3", "h4", "h5", "h6", "hgroup"}
OUTSIDE_NAMES = {"header", "head", "top", "bottom"}

_part = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*+>?|<(/?)([A-Za-z][^\s/>]*+)((?:[^>\"']|\"[^\"]*+\"|'[^']*+')*+)>|<(?=/?[A-Za-z]).*\Z", re.S)
_attribute = re.compile(r"([^\s=/\"'>]+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?")
_words = re.compile(r"[A-Za-z]+")

#: Kinds of tokens: an element that may hold the main slots, one that holds lines of text, a heading, an article or main element, a text.
CONTAINER, LINE, HEADING, ARTICLE, TEXT = range(5)


class Block:
    __slots__ = ("text", "path", "unlinked", "unwanted", "article", "main")

    def __init__(self, text: str, path: tuple[int, ...], unlinked: int, unwanted: bool, article: bool, main: bool):
        self.text, self.path, self.unlinked, self.unwanted, self.article, self.main = text, path, unlinked, unwanted, article, main

    def token(self) -> int:
        return _hash(self.path[-1], self.text)


def _hash(parent: int, name: str) -> int:
    """A token's name as a signed 64-bit number: its text or tag under its parent's."""
    h = xxh64_intdigest(name.encode("utf-8", "replace"), parent & (1 << 64) - 1)
    return h - (1 << 64) if h >> 63 else h


def _attributes(source: str) -> dict[str, str]:
    return {k.lower(): entities.unescape(a or b or c or "") for k, a, b, c in _attribute.findall(source)} if source.strip() else {}


def _unwanted(tag: str, own: dict[str, str], in_article: bool) -> bool:
    if tag == "header":
        return not in_article
    if tag in LEFT_OUT or "hidden" in own or own.get("role", "").lower() in ROLES or own.get("aria-hidden", "").lower() == "true":
        return True
    if tag in ("body", "html", "main", "article") and "comment" not in own.get("class", ""):
        return False
    names = {w.lower() for w in _words.findall(own.get("class", "") + " " + own.get("id", ""))}
    return bool(names & NAMES) or (not in_article and bool(names & OUTSIDE_NAMES)) or "display:none" in own.get("style", "").replace(" ", "").lower()


class _Open:
    """An open element."""

    __slots__ = ("tag", "unwanted", "cut", "article", "main", "link", "path")

    def __init__(self, tag: str, unwanted: bool, cut: bool, article: bool, main: bool, link: bool, path: tuple[int, ...]):
        self.tag, self.unwanted, self.article, self.main, self.link, self.path = tag, unwanted, article, main, link, path
        self.cut = cut  # an unwanted inline part of a wanted block: its text belongs nowhere


def parse(source: str) -> tuple[list[Block], list[tuple[int, int, int]]]:
    """The text blocks in page order, and (token, parent, kind) of all start tags but inline ones."""
    stack = [_Open("", False, False, False, False, False, (0,))]
    blocks: list[Block] = []
    tags: list[tuple[int, int, int]] = []
    held: list[str] = []
    unlinked = at = 0

    def close() -> None:
        nonlocal unlinked
        if held:
            text = " ".join(entities.unescape("".join(held)).split())
            held.clear()
            if text:
                top = stack[-1]
                blocks.append(Block(text, top.path, min(unlinked, len(text)), top.unwanted, top.article, top.main))
        unlinked = 0

    while at < len(source):
        found = _part.search(source, at)
        text = source[at : found.start() if found else len(source)]
        if text and not stack[-1].cut:
            held.append(text)
            if not stack[-1].link:
                unlinked += len(text)
        if not found:
            break
        at = found.end()
        end, tag = found.group(1), (found.group(2) or "").lower()
        if not tag:
            continue
        if tag not in INLINE:
            close()
        if end:
            for i in range(len(stack) - 1, 0, -1):
                if stack[i].tag == tag:
                    del stack[i:]
                    break
            continue
        own = _attributes(found.group(3))
        if tag in ("p", "li", "tr", "td", "th", "dt", "dd", "option") and stack[-1].tag == tag:
            stack.pop()  # these end where the next begins
        top = stack[-1]
        path, article, unwanted = top.path, top.article, top.unwanted or _unwanted(tag, own, top.article)
        if tag not in INLINE:
            main_part = not unwanted and (tag in ("article", "main") or own.get("role") == "main" or own.get("itemprop") == "articleBody")
            kind = ARTICLE if main_part else HEADING if tag in HEADINGS else LINE if tag in TEXT_LEVEL else CONTAINER
            path = (*path, _hash(path[-1], f"<{tag}.{own.get('class', '')}"))
            tags.append((path[-1], path[-2], kind))
        if tag in RAW:
            stop = re.compile(rf"</{tag}(?=[\s/>])[^>]*+>?", re.I).search(source, at)
            at = stop.end() if stop else len(source)
            continue
        if tag in VOID or found.group(3).rstrip().endswith("/"):
            continue
        main = top.main or (not unwanted and (tag == "main" or own.get("role") == "main" or own.get("itemprop") == "articleBody"))
        cut = tag in INLINE and (top.cut or (unwanted and not top.unwanted))
        stack.append(_Open(tag, unwanted, cut, article or (tag == "article" and not unwanted), main, top.link or tag == "a", path))
    close()
    return blocks, tags


def page_tokens(source: str) -> dict[int, list[int]]:
    """token -> [parent, kind, how often, place of the first, text under it without links]."""
    blocks, tags = parse(source)
    out: dict[int, list[int]] = {}
    for place, (token, parent, kind) in enumerate(tags):
        if token in out:
            out[token][2] += 1
        else:
            out[token] = [parent, kind, 1, place, 0]
    for b in blocks:
        for token in b.path[1:]:
            out[token][4] += b.unlinked
        if not b.article and not b.unwanted:
            own = out.setdefault(b.token(), [b.path[-1], TEXT, 0, 0, 0])
            own[2] += 1
            own[4] += b.unlinked
    return out


TOKENS = "host string, page long, weight double, token long, parent long, kind int, n int, place int, mass long"


def _tokens(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        cols: list[list] = [[] for _ in range(9)]
        for host, page, weight, source in zip(*(batch.column(i).to_pylist() for i in range(4)), strict=True):
            for token, (parent, kind, n, place, mass) in page_tokens(source).items():
                for col, value in zip(cols, (host, page, weight, token, parent, kind, n, place, mass), strict=True):
                    col.append(value)
        kinds = [pa.string(), pa.int64(), pa.float64(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.int64()]
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=[f.split()[0] for f in TOKENS.split(", ")])


def deduce(tokens: list[dict]) -> dict:
    """A host's template from its frequent tokens: the main element, the root's tokens in order, the repeated texts.

    ``tokens``: token, parent, kind, vector, once (one occurrence on each page that has
    it), support, place (mean) and mass. Parents of a frequent token are frequent.
    """
    at = {t["token"]: t for t in tokens}
    classes: dict[tuple, list[dict]] = {}
    for t in tokens:
        classes.setdefault(t["vector"], []).append(t)
    valid = [c for c in classes.values() if len(c) >= LEAST_CLASS]
    single = [c for c in valid if all(t["once"] for t in c) and any(t["kind"] != TEXT for t in c)]
    if not single:
        return {"main": 0, "root": [], "texts": []}
    root = max(single, key=lambda c: (round(c[0]["support"], 6), len(c), -min(t["token"] for t in c)))
    order = sorted((t for t in root if t["kind"] != TEXT), key=lambda t: (t["place"], t["token"]))
    rank = {t["token"]: i for i, t in enumerate(order)}

    def chain(token: int) -> list[int]:
        """The token and the elements around it, innermost first."""
        out = []
        while token in at:
            out.append(token)
            token = at[token]["parent"]
        return out

    def slot(t: dict) -> int:
        """The root element that a token lies in; 0 for none."""
        return next((x for x in chain(t["token"]) if x in rank), 0)

    nested = [c for c in valid if c is not root and len({slot(t) for t in c}) == 1]
    texts = [t for c in [root, *nested] for t in c if t["kind"] == TEXT]
    mass = {t["token"]: t["mass"] for t in tokens}
    for t in texts:
        for x in chain(t["parent"]):
            mass[x] -= t["mass"]
    main, held = 0, sum(mass[t["token"]] for t in order if not any(x in rank for x in chain(t["parent"])))
    while main == 0 or at[main]["kind"] == CONTAINER:
        inner = [t for t in order if t["kind"] in (CONTAINER, ARTICLE) and slot({"token": t["parent"]}) == main]
        best = max(inner, key=lambda t: (mass[t["token"]], -rank[t["token"]]), default=None)
        if best is None or held <= 0 or mass[best["token"]] < MAIN_SHARE * held:
            break
        left = [t for t in tokens if t["kind"] == HEADING and mass[t["token"]] > 0 and best["token"] not in chain(t["token"])]
        if any(main == 0 or main in chain(t["token"]) for t in left):
            break
        main, held = best["token"], mass[best["token"]]
    return {"main": main, "root": [t["token"] for t in order], "texts": sorted(t["token"] for t in texts)}


def _deduced(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        found = [deduce([t | {"vector": (t["v1"], t["v2"])} for t in tokens]) for tokens in batch.column("tokens").to_pylist()]
        columns = [pa.array([f["main"] for f in found], pa.int64()), *(pa.array([f[k] for f in found], pa.list_(pa.int64())) for k in ("root", "texts"))]
        yield pa.RecordBatch.from_arrays([batch.column("host"), *columns], names=["host", "main", "root", "texts"])


def _host(url: Column) -> Column:
    found = F.lower(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#]*)", 1))
    return F.when(found != "", found)


def vectors(pages: DataFrame) -> DataFrame:
    """(host, token, parent, kind, v1, v2, once, support, place, mass) of the tokens on nearly all of a host's distinct pages."""
    rows = pages.where("html is not null").select(_host(F.col("url")).alias("host"), F.xxhash64("html").alias("page"), F.xxhash64("page_id", "url").alias("row"), "html").where("host is not null")
    # Of equal pages the row of the smallest hash speaks; rows equal in all share its weight.
    each = rows.groupBy("host", "page", "row").agg(F.count(F.lit(1)).alias("m")).groupBy("host", "page").agg(F.min(F.struct("row", "m")).alias("one"), F.sum("m").alias("rows"))
    each = staged(each.select("host", "page", "rows", F.col("one.row").alias("speaks"), F.col("one.m").alias("m")))
    sizes = each.groupBy("host").agg(F.count(F.lit(1)).alias("pages")).where(F.col("pages") >= LEAST_PAGES)
    many = each.where("rows > 1").select("host", "page", "speaks", "m")
    if many.count() <= BROADCAST_PAGES:
        many = F.broadcast(many)
    speaking = rows.join(many, ["host", "page"], "left").where("speaks is null or speaks = row").select("host", "page", (1 / F.coalesce("m", F.lit(1))).alias("weight"), "html")
    tokens = speaking.mapInArrow(_tokens, TOKENS).withColumn("h", F.xxhash64("page", "n"))
    # Two sums of 32 bits each: a vector's name that no order and no number of equal rows changes for the worse.
    own = tokens.groupBy("host", "token").agg(
        F.min("parent").alias("parent"), F.min("kind").alias("kind"), F.sum(F.shiftrightunsigned("h", 32)).alias("v1"), F.sum(F.col("h").bitwiseAND(0xFFFFFFFF)).alias("v2"),
        (F.max("n") == 1).alias("once"), F.sum("weight").alias("support"), F.avg("place").alias("place"), F.sum("mass").alias("mass"),
    )
    return own.join(sizes, "host").where(F.col("support") >= F.greatest(F.lit(LEAST_PAGES), F.ceil(F.col("pages") * LEAST_SHARE)) - 1e-6).drop("pages")


def template(pages: DataFrame) -> DataFrame:
    """(host, main, root, texts): each host's template.

    A template is at most as large as a page, as each token occurs on nearly all of them.
    """
    one = F.struct("token", "parent", "kind", "v1", "v2", "once", "support", "place", "mass")
    return vectors(pages).groupBy("host").agg(F.collect_list(one).alias("tokens")).mapInArrow(_deduced, "host string, main long, root array<long>, texts array<long>")


def main_text(source: str, main: int = 0, root: dict[int, int] | None = None, texts: frozenset[int] = frozenset()) -> str:
    """The blocks in the main slots, less what the template repeats; names are checked last.

    ``root``: the place of each of the root's tokens in the template.
    """
    blocks, tags = parse(source)
    if root:
        places = [root[t] for t, _, _ in tags if t in root]
        if (main == 0 or any(t == main for t, _, _ in tags)) and places == sorted(set(places)):
            blocks = [b for b in blocks if main == 0 or main in b.path]
            texts_here = texts
        else:
            texts_here = frozenset()
    else:
        texts_here = frozenset()
    blocks = [b for b in blocks if not b.unwanted]
    for within in ("article", "main"):
        if any(getattr(b, within) for b in blocks):
            blocks = [b for b in blocks if getattr(b, within)]
            break
    return "\n".join(b.text for b in blocks if b.article or not texts_here or b.token() not in texts_here)


def _extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        texts: list[str] = []
        rows = zip(*(batch.column(i).to_pylist() for i in range(2, 6)), strict=True)
        for (main, root, repeated), same in groupby(rows, lambda r: r[1:]):
            places, known = {t: i for i, t in enumerate(root or ())}, frozenset(repeated or ())
            texts += [main_text(r[0] or "", main or 0, places, known) for r in same]
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])


def _large_hosts(hosts: DataFrame) -> DataFrame:
    """(host, salts): the hosts whose pages are dealt over several tasks, ``1 / LARGE_SHARE`` at most."""
    least = hosts.count() * LARGE_SHARE
    sizes = hosts.where("host is not null").groupBy("host").agg(F.count(F.lit(1)).alias("pages"))
    return sizes.where(F.col("pages") > least).select("host", F.lit(SALTS).alias("salts"))


def extract(pages: DataFrame) -> DataFrame:
    """(page_id, url, text, n_chars) of every row.

    Templates of a checked size are broadcast, so pages are not exchanged. Beyond it pages
    meet their host's template by (host, salt); only large hosts have several salts, so the
    copies of their templates stay few and no host is one task's work.
    """
    rows = pages.select(F.col("page_id").cast("long"), "url", "html", _host(F.col("url")).alias("host"))
    found = staged(template(pages))
    numbers = found.agg(F.coalesce(F.sum(F.size("root") + F.size("texts") + 8), F.lit(0))).first()[0]
    if numbers <= BROADCAST_NUMBERS:
        joined = rows.join(F.broadcast(found), "host", "left")
    else:
        large = F.broadcast(_large_hosts(rows.select("host")))
        salt = F.pmod(F.xxhash64("page_id", "url"), F.coalesce("salts", F.lit(1))).cast("int")
        dealt = rows.join(large, "host", "left").withColumn("salt", salt).drop("salts")
        copies = found.join(large, "host", "left").select("host", "main", "root", "texts", F.explode(F.sequence(F.lit(0), F.coalesce("salts", F.lit(1)) - 1)).alias("salt"))
        joined = dealt.join(copies, ["host", "salt"], "left")
    return joined.select("page_id", "url", "html", "main", "root", "texts").mapInArrow(_extract, "page_id long, url string, text string, n_chars long")
