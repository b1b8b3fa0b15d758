"""Main text of web pages by template deduction over the pages of a host.

1. Each page is read as a stream of tags; a token is a start tag with the path of its open elements (and its
   class). Per host and token Spark adds up a signature of the occurrence vector (how often the token comes in
   each page), so tokens with equal vectors meet without any vector being gathered.
2. Tokens of a host with equal signatures are an equivalence class. The class of the page itself, once in every
   page, is the root of the template; a class is valid if its outermost tokens open inside one slot, and valid
   classes nest by that slot into the template, from the root down. A slot is the text right under a token; its
   size, its links and whether it ever changes are known from step 1.
3. What the template fixes is left out: a slot is constant if at least three pages and half of the host's have it and
   nine tenths of these the same text, in all inline elements of its block; a host with nothing else keeps its
   constant slots. Of the slots that remain, those are chrome whose element (menus, forms, scripts, ...) or name says so.
   The main slot is the deepest container of the template that comes once in most pages (pages without html aren't
   counted, and odd pages don't undo a host's template) and holds nearly all remaining text. Pages are read again
   and the remaining slots' text in the main slot is extracted block by block.

A page is read once, in time and memory in proportion to it: paths are 64-bit numbers made from the parent's.

Templates hold the tokens of at least half of a host's pages, so they are bounded by a page's size; they are
broadcast up to ``broadcast_hosts`` hosts, else joined by host.

Defined cases: null or empty html gives an empty text; a page without its template's container is taken whole,
without chrome; a page whose text is all in elements that only their names make chrome keeps it; a null url is a
host of its own; repeated rows count each; a single page is its own template.
"""

from __future__ import annotations

import html as entities
import re
import zlib
from collections import Counter, defaultdict
from collections.abc import Iterator
from typing import NamedTuple

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import frozen, in_slices
from .graph import unplaced

_OPEN = re.compile(r"<(/?)([A-Za-z][^\s/>]*)")
_ATTRS = re.compile(r"""(?:[^>"']+|"[^"]*"|'[^']*')*+>""")
_NAMES = re.compile(r"""\b(class|id|role)\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+)""", re.I)
_HIDDEN = re.compile(r"""(?:^|\s)hidden(?:\s|=|$)|aria-hidden\s*=\s*["']?true|display\s*:\s*none""", re.I)

# Elements of the HTML standard by how they act on text.
VOID = set("area base br col embed hr img input link meta param source track wbr".split())
RAW = set("script style noscript template textarea title iframe xmp".split())
INLINE = set("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr img".split())
CHROME = set("head nav header footer aside form script style noscript template button select option textarea input iframe object svg canvas dialog menu title".split())
CONTAINER = set("body main article section div td".split())
CHROME_NAME = re.compile(
    r"(?:^|[\s_-])(?:ads?|advert\w*|sponsor\w*|promo\w*|banner|cookies?|consent|gdpr|notices?|alert|popup|modal|overlay|newsletter|subscribe|sidebar|widgets?|menu|nav|navbar|navigation"
    r"|breadcrumbs?|footer|header|masthead|contentinfo|complementary|comments?|disqus|repl(?:y|ies)|respond|related|recommend\w*|share|sharing|social|toolbar|pagination|pager|login|signup|search)(?:$|[\s_-])",
    re.I,
)
CLOSES_P = set("address article aside blockquote details div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split())
CLOSES_SAME = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}


class _PathKeys(dict):
    """64-bit numbers of the paths of open elements by (the parent's, own label), remembered up to a bound."""

    def __missing__(self, at: tuple[int, str]) -> int:
        import xxhash

        if len(self) > 100_000:
            self.clear()
        k = xxhash.xxh3_64_intdigest(at[1].encode("utf-8", "surrogatepass"), seed=at[0] & (1 << 64) - 1)
        self[at] = k = k - (1 << 64) if k >> 63 else k
        return k


_path_key = _PathKeys()
ROOT = 0
WRITTEN_ROOT = "#page"


class Element(NamedTuple):
    tag: str
    path: int
    block: int  # path of the block the element's text belongs to: its own, or that around inline elements
    chrome: bool  # by element
    named: bool  # by name
    within: bool  # in the main slot


NOTHING = Element("", ROOT, ROOT, False, False, False)


class Reader:
    """Goes through one page once. A tag whose quotes never close ends at the next ">"; after ``odd_tags`` of these
    quotes are not looked at any more, so that time stays in proportion to the page."""

    def __init__(self, main: int | None = None, odd_tags: int = 50):
        self.stack: list[Element] = []
        self.open: Counter[str] = Counter()
        self.main, self.odd_tags = main, odd_tags

    def pieces(self, page: str) -> Iterator[tuple[str, str, str]]:
        """("text", "", text), ("end", tag, ""), ("start", tag, attributes); elements whose content is no markup are skipped."""
        at, n, odd = 0, len(page), 0
        while at < n:
            lt = page.find("<", at)
            if lt != at:
                yield "text", "", page[at : lt if lt >= 0 else n]
                if lt < 0:
                    return
            at = lt
            if page.startswith(("<!--", "<![CDATA["), at):
                mark = "-->" if page.startswith("<!--", at) else "]]>"
                end = page.find(mark, at)
                at = end + 3 if end >= 0 else n
                continue
            if (gt := page.find(">", at)) < 0:  # no tag ends any more
                end = page.find("<!--", at)
                yield "text", "", page[at : end if end >= 0 else n]
                return
            if page[at + 1] in "!?":
                at = gt + 1
                continue
            if (m := _OPEN.match(page, at)) is None:
                yield "text", "", "<"
                at += 1
                continue
            end = None
            if odd < self.odd_tags:
                end = _ATTRS.match(page, m.end())
                odd += end is None
            stop = end.end() if end else page.find(">", m.end()) + 1
            tag, attrs, at = m[2].lower(), page[m.end() : stop - 1], stop
            yield ("end" if m[1] else "start"), tag, attrs
            if not m[1] and tag in RAW and not attrs.endswith("/"):
                end = re.compile(rf"</{re.escape(tag)}\b[^>]*>", re.I).search(page, at)
                at = end.end() if end else n

    def events(self, page: str) -> Iterator[tuple]:
        """("open", path, parent, block, tag), ("break",) between blocks, ("text", text)."""
        for kind, tag, rest in self.pieces(page):
            if kind == "text":
                yield ("text", rest)
            elif kind == "end":
                if self.open[tag]:
                    while self.pop().tag != tag:
                        pass
                if tag not in INLINE:
                    yield ("break",)
            elif tag == "br":
                yield ("text", " ")
            else:
                if tag not in INLINE:
                    yield ("break",)
                self.close_implied(tag)
                names = [(a.lower(), v.strip("\"'")) for a, v in _NAMES.findall(rest)] if "=" in rest else []
                label = tag + "".join(f".{v.split()[0]}" for a, v in names if a == "class" and v.split())
                top = self.top
                path = _path_key[top.path, label]
                block = top.block if tag in INLINE else path
                yield ("open", path, top.path, block, tag)
                if tag in VOID or rest.endswith("/") or tag in RAW:
                    continue
                chrome = top.chrome or tag in CHROME or bool(rest and _HIDDEN.search(rest))
                named = top.named or any(CHROME_NAME.search(v) for _, v in names)
                self.stack.append(Element(tag, path, block, chrome, named, top.within or path == self.main))
                self.open[tag] += 1

    def pop(self) -> Element:
        x = self.stack.pop()
        self.open[x.tag] -= 1
        return x

    def cut(self, k: int) -> None:
        while len(self.stack) > k:
            self.pop()

    def close_implied(self, tag: str) -> None:
        stack = self.stack
        if tag in CLOSES_P and self.open["p"]:
            for k in range(len(stack) - 1, -1, -1):
                if stack[k].tag == "p":
                    self.cut(k)
                    break
                if stack[k].tag not in INLINE:
                    break
        if (same := CLOSES_SAME.get(tag)) is not None and any(self.open[x] for x in same):
            for k in range(len(stack) - 1, -1, -1):
                if stack[k].tag in same:
                    self.cut(k)
                    break
                if stack[k].tag in ("ul", "ol", "dl", "table", "select"):
                    break

    @property
    def top(self) -> Element:
        return self.stack[-1] if self.stack else NOTHING


#: Of a token of a page: its path, that of its parent and of its block, how deep it is, whether it can hold a main slot, occurrences, characters right under it, of these in links, whether it is chrome, key of that text.
TOKEN = "token bigint, parent bigint, block bigint, depth bigint, holds boolean, n bigint, chars bigint, links bigint, chrome boolean, shown bigint"


def page_tokens(page: str) -> list[list]:
    """The tokens of a page: its start tags by path, and the page itself (ROOT), as lists of TOKEN's columns."""
    seen: dict[int, list] = {ROOT: [ROOT, ROOT, ROOT, 0, False, 1, 0, 0, False, 0]}
    reader = Reader()
    for kind, *what in reader.events(page):
        if kind == "open":
            path, parent, block, tag = what
            if path not in seen:
                seen[path] = [path, parent, block, seen[parent][3] + 1, tag in CONTAINER, 0, 0, 0, False, 0]
            seen[path][5] += 1
        elif kind == "text" and (text := what[0].strip()):
            top = reader.top
            slot = seen[top.path]
            slot[6] += len(text)
            slot[7] += len(text) if reader.open["a"] else 0
            slot[8] = top.chrome or top.named
            slot[9] = (slot[9] * 31 + zlib.crc32(text.encode("utf-8", "surrogatepass"))) % (1 << 40)
    return list(seen.values())


def blocks(page: str, main: int | None, fixed: frozenset[int] = frozenset()) -> list[str]:
    """The text blocks of the main slot, in page order, without those of the slots in fixed."""
    out: dict[int, list[str]] = {0: [], 1: [], 2: []}  # strict; without the container; without chrome by name
    now: dict[int, list[str]] = {k: [] for k in out}

    def flush():
        for k, parts in now.items():
            if parts:
                if text := " ".join("".join(parts).split()):
                    out[k].append(text)
                parts.clear()

    reader = Reader(main)
    for kind, *what in reader.events(page):
        if kind == "break":
            flush()
        elif kind == "text":
            top = reader.top
            if top.chrome or top.path in fixed:
                continue
            text = entities.unescape(what[0])
            within = main is None or top.within
            if within and not top.named:
                now[0].append(text)
            if not top.named:
                now[1].append(text)
            if within:
                now[2].append(text)
    flush()
    return out[0] or out[1] or out[2]


def placed(tokens: list[dict]) -> list[dict]:
    """Tokens whose path is written out (">body>nav.menu", the page itself WRITTEN_ROOT), with what the path says: parent,
    block, depth, holds. Where no counts are given, the tokens with the page's own vector come once in every page."""
    page = next(((t["sig1"], t["sig2"]) for t in tokens if t["token"] == WRITTEN_ROOT), None)
    made = []
    for t in tokens:
        steps = [] if t["token"] == WRITTEN_ROOT else t["token"].split(">")[1:]
        tags = [x.split(".")[0] for x in steps]
        n = len(steps)
        while n and tags[n - 1] in INLINE:
            n -= 1
        path = lambda k, steps=steps: "".join(f">{x}" for x in steps[:k]) or WRITTEN_ROOT
        holds = bool(tags) and tags[-1] in CONTAINER
        once = int((t["sig1"], t["sig2"]) == page)
        made.append({"parent": path(len(steps) - 1) if steps else WRITTEN_ROOT, "block": path(n), "depth": len(steps), "holds": holds, "pages": 1, "once": once, **t, "token": path(len(steps))})
    return made


def deduce(tokens: list[dict]) -> dict:
    """A host's template from its tokens: classes, how they nest, and the container of the main slot. Paths are numbers,
    with the columns of TOKEN, or written out (``placed``).

    A class is valid if its outermost tokens open inside one slot; a valid class whose slot belongs to the template
    belongs to it too, beginning with the page's own class. Only tokens of the template or those that come once in
    most pages (odd pages take them out of the page's class) can hold the main slot."""
    page = ROOT
    if any(isinstance(t["token"], str) for t in tokens):
        tokens, page = placed(tokens), WRITTEN_ROOT
    classes: dict[tuple, list[dict]] = defaultdict(list)
    for t in tokens:
        classes[(t["sig1"], t["sig2"])].append(t)
    class_of = {t["token"]: key for key, ts in classes.items() for t in ts}
    root = class_of.get(page)
    nested: dict[tuple, int] = {}  # class -> the slot it lies in
    for key, ts in classes.items():
        names = {t["token"] for t in ts}
        tops = {t["parent"] for t in ts if t["token"] != page and t["parent"] not in names}
        if key != root and len(tops) == 1:
            nested[key] = tops.pop()
    template, grown = {root}, True
    while grown:
        grown = {key for key, slot in nested.items() if key not in template and class_of.get(slot) in template}
        template |= grown
    mixed = {t["block"] for t in tokens if t["chars"] and not t["constant"]}
    fixed = {t["token"] for t in tokens if t["constant"] and t["chars"] and t["block"] not in mixed}
    if not any(t["chars"] > t["links"] for t in tokens if not t["chrome"] and t["token"] not in fixed):
        fixed = set()
    held = {t["token"]: 0 if t["chrome"] or t["token"] in fixed else max(0, t["chars"] - t["links"]) for t in tokens}
    total = sum(held.values())
    for t in sorted(tokens, key=lambda t: -t["depth"]):
        if t["token"] != page and t["parent"] in held:
            held[t["parent"]] += held[t["token"]]
    n_pages = max((t["pages"] for t in tokens if t["token"] == page), default=0)
    best = max(
        (
            (t["depth"], t["token"])
            for t in tokens
            if t["holds"] and total and held[t["token"]] >= 0.9 * total and 2 * t["once"] > n_pages and (class_of[t["token"]] in template or 10 * t["once"] >= 9 * t["pages"])
        ),
        default=None,
    )
    return {"main": best[1] if best else None, "fixed": sorted(fixed), "classes": len(classes), "valid": len(template)}


def host_of(url) -> F.Column:
    return F.coalesce(F.lower(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]*)", 1)), F.lit(""))


def templates(pages: DataFrame, support: float = 0.5) -> DataFrame:
    """host, main (path of the main slot's container, or null), fixed (paths of constant slots), n_classes, n_valid over pages of page_id, host, html."""
    schema = f"host string, page bigint, {TOKEN}"
    names, kinds = zip(*(c.split() for c in schema.split(", ")), strict=True)
    types = [{"string": pa.string(), "boolean": pa.bool_()}.get(k, pa.int64()) for k in kinds]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in in_slices(batches):
            rows = []
            for page, host, page_html in zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True):
                if page_html and page_html.strip():
                    rows += [(host, page, *v) for v in page_tokens(page_html)]
            cols = list(zip(*rows, strict=True)) or [[]] * len(names)
            yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(cols, types, strict=True)], names=names)

    h, fixed_by_path = F.xxhash64("page", "n"), ("parent", "block", "depth", "holds")
    seen = pages.select("page_id", "host", "html").mapInArrow(run, schema).filter("n > 0")
    # pages with one text of a slot are counted first: the commonest text's share says whether the slot is constant
    seen = seen.groupBy("host", "token", "shown").agg(
        F.sum(h.bitwiseAND(0xFFFFFFFF)).alias("sig1"),
        F.sum(F.shiftrightunsigned(h, 32)).alias("sig2"),
        F.count("*").alias("pages"),
        F.count(F.when(F.col("n") == 1, 1)).alias("once"),
        F.sum("chars").alias("chars"),
        F.sum("links").alias("links"),
        F.max("chrome").alias("chrome"),
        *(F.max(c).alias(c) for c in fixed_by_path),
    )
    added = [F.sum(c).alias(c) for c in ("sig1", "sig2", "once", "chars", "links")]
    seen = seen.groupBy("host", "token").agg(*added, F.sum("pages").alias("pages"), F.max("pages").alias("same"), F.max("chrome").alias("chrome"), *(F.max(c).alias(c) for c in fixed_by_path))
    seen = seen.withColumn("constant", (F.col("pages") >= 3) & (10 * F.col("same") >= 9 * F.col("pages"))).drop("same")
    seen = frozen(seen)
    size = seen.filter(F.col("token") == ROOT).select("host", F.col("pages").alias("host_pages"))
    common = seen.join(size, "host").filter(F.col("pages") >= support * F.col("host_pages"))
    token = F.struct("token", "parent", "block", "depth", "holds", "sig1", "sig2", "pages", "once", "chars", "links", "chrome", "constant")
    per_host = common.groupBy("host").agg(F.collect_list(token).alias("tokens"))

    def build(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            made = [deduce(t) for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array([m["main"] for m in made], pa.int64()), pa.array([m["fixed"] for m in made], pa.list_(pa.int64())), *[pa.array([m[k] for m in made], pa.int32()) for k in ("classes", "valid")]],
                names=["host", "main", "fixed", "n_classes", "n_valid"],
            )

    return per_host.mapInArrow(build, "host string, main bigint, fixed array<bigint>, n_classes int, n_valid int")


def extract(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", broadcast_hosts: int = 100_000) -> DataFrame:
    """page_id, url, text (blocks parted by two line breaks), n_chars."""
    rows = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).alias("url"), host_of(F.col(url_col)).alias("host"), F.col(html_col).alias("html"))
    made = frozen(templates(rows).withColumn("host_key", F.xxhash64("host")))
    if made.count() <= broadcast_hosts:
        joined = rows.join(F.broadcast(made.select("host", "main", "fixed")), "host", "left")
    else:
        joined = rows.withColumn("host_key", F.xxhash64("host")).join(unplaced(made.select("host_key", "main", "fixed"), "host_key"), "host_key", "left")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in in_slices(batches):
            text = ["\n\n".join(blocks(page or "", main, frozenset(fixed or ()))) for page, main, fixed in zip(*(batch.column(k).to_pylist() for k in (2, 3, 4)), strict=True)]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(1), pa.array(text, pa.string()), pa.array([len(t) for t in text], pa.int64())], names=["page_id", "url", "text", "n_chars"]
            )

    return joined.select("page_id", "url", "html", "main", "fixed").mapInArrow(run, "page_id bigint, url string, text string, n_chars bigint")
