"""Main text of web pages by site template removal.

Every page is parsed into element subtrees, and each gets two hashes: one of its content (tag, class
and text of everything in it) and, outside the page's article, one of its shape (the same without the text, and with equal children
counted once). Spark counts, per host, on how many different pages each hash stands
(pages with the same body count once, so copies of one article don't make its
parts a template). A subtree whose content recurs is furniture wherever it stands, one whose shape recurs
is furniture outside an article: a menu, notice or advert has other words on each page but the same frame. Such
subtrees are deleted. Paragraphs, headings and list items inside an article are never taken for templates: a passage may recur in the
articles of a host and still be text. Nothing inside an article goes by its class or id.

An aid on all pages are the kinds of element that HTML itself sets apart from the main text (menus,
footers, asides, forms, scripts, and what is hidden or has such a role). Where counting can't tell, because the host has under ``LEAST_PAGES`` different
pages, what stands in an article or main element is the text, and class names outside decide where there is none;
these names also decide on pages without an article, whose frames are not counted by shape.

Edge cases: a null html is an empty page with an empty text; a null or odd url has
the empty host, whose pages share no templates; unclosed and misnested tags are
closed as browsers do for paragraphs, items and cells; very long pages are
parsed whole; repeated rows give repeated results; an empty table gives an empty
result; other columns are dropped.
"""

from __future__ import annotations

import hashlib
import html as entities
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from margin_engine.llm.shared import cut, small, table

#: A subtree is a template from this many different pages of its host on.
LEAST_PAGES = 5
#: Rows of (host, subtree), of hosts, and of pages' deleted subtrees that are broadcast at most (under 100 bytes each); beyond, they are joined by shuffle.
MOST_ROWS = 100_000

#: Elements by their role in HTML.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title xmp iframe noembed noframes noscript template svg math".split())
BLOCK = frozenset(
    "address article aside blockquote body center details dialog dd div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul caption search".split()
)
LEAF = frozenset("p h1 h2 h3 h4 h5 h6 li dt dd td th tr pre blockquote figcaption figure caption".split())
FURNITURE = frozenset("nav footer aside form button select option label input datalist dialog menu object canvas audio video head search".split())
ROLES = frozenset("navigation banner contentinfo complementary search form dialog alertdialog alert menu menubar toolbar".split())
NAMES = frozenset(
    "ad ads adv advert adverts advertisement advertising adsense sponsor sponsored promo promotion banner cookie cookies consent gdpr notice notification newsletter subscribe subscription signup popup modal overlay sidebar sidenav menu nav navbar navigation breadcrumb breadcrumbs comment comments disqus respond reply replies footer masthead related recommended share sharing social widget toolbar pagination pager skip login".split()
)
#: Of a page's header, but not of an article's.
OUTER_NAMES = frozenset(["header", "topbar", "hero"])
CLOSES = {"li": ({"li"}, {"ul", "ol", "menu"}), "dt": ({"dt", "dd"}, {"dl"}), "dd": ({"dt", "dd"}, {"dl"}), "tr": ({"tr", "td", "th"}, {"table"}), "td": ({"td", "th"}, {"tr", "table"}), "th": ({"td", "th"}, {"tr", "table"})}

MARKUP = re.compile(r"""<!--.*?(?:-->|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>"']|"[^"]*"|'[^']*')*)>|<[!?/][^>]*>""", re.S)
ATTRIBUTE = re.compile(r"""([^\s"'=<>/]+)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+)))?""")
HIDDEN = re.compile(r"display\s*:\s*none|visibility\s*:\s*hidden")


def _hash(label: str, parts: list[bytes]) -> bytes:
    return hashlib.blake2b(b"\0".join([label.encode("utf-8", "surrogatepass"), *parts]), digest_size=8).digest()


class Element:
    """An element; its hashes are worked out when they are asked for."""

    __slots__ = ("tag", "off", "named", "parts", "inside", "within", "holds", "label", "_hashes")

    def __init__(self, tag: str, off: bool, named: bool, inside: bool, within: bool, label: str):
        self.tag, self.off, self.named, self.inside, self.within, self.label = tag, off, named, inside, within, label
        self.parts: list[str | Element] = []
        self.holds = inside
        self._hashes: list[bytes] | None = None

    def hashes(self) -> list[bytes]:
        """[content, shape]"""
        waiting = [self]  # no recursion: pages nest as deep as they like
        while waiting:
            e = waiting[-1]
            missing = [] if e._hashes else [x for x in e.parts if isinstance(x, Element) and not x._hashes]
            if missing:
                waiting += missing
                continue
            waiting.pop()
            if not e._hashes:
                content = [x.encode("utf-8", "surrogatepass") if isinstance(x, str) else x._hashes[0] for x in e.parts]
                shapes = sorted({x._hashes[1] for x in e.parts if not isinstance(x, str)})
                e._hashes = [_hash(e.label, content), _hash("shape " + e.label, shapes)]
        return self._hashes


def _attributes(text: str) -> dict[str, str]:
    if not text.strip():
        return {}
    return {m[1].lower(): entities.unescape(m[2] or m[3] or m[4] or "") for m in ATTRIBUTE.finditer(text)}


def _furniture(tag: str, attrs: dict[str, str], inside: bool) -> bool:
    """Whether HTML itself sets the element apart from the main text."""
    if tag in FURNITURE or tag == "header" and not inside:
        return True
    if not attrs or tag in ("html", "body", "main"):
        return False
    return bool(attrs.get("role", "").lower() in ROLES or "hidden" in attrs or attrs.get("aria-hidden") == "true" or HIDDEN.search(attrs.get("style", "")))


def _named(tag: str, attrs: dict[str, str]) -> bool:
    """Whether class or id name the element as furniture."""
    if not attrs or tag in ("html", "body", "main"):
        return False
    return bool(set(re.split(r"[^a-z0-9]+", f"{attrs.get('class', '')} {attrs.get('id', '')}".lower())) & (NAMES | OUTER_NAMES))


class Page:
    """Blocks of text of a page, each with the elements it stands in."""

    def __init__(self, source: str):
        self.blocks: list[tuple[str, tuple[Element, ...], bool]] = []
        self.elements: list[Element] = []
        self.open: list[Element] = []
        self.text: list[str] = []
        self.has_article = False
        self._read(source)

    def _flush(self) -> None:
        if self.text:
            words = " ".join("".join(self.text).split())
            self.text = []
            if words:
                if self.open:
                    self.open[-1].parts.append(words)
                if not any(e.off for e in self.open):
                    self.blocks.append((words, tuple(self.open), bool(self.open) and (self.open[-1].inside or self.open[-1].within)))

    def _close(self, upto: int) -> None:
        """Close the open elements from index ``upto`` on."""
        while len(self.open) > upto:
            if self.open[-1].tag in BLOCK or len(self.open) == 1:
                self._flush()
            e = self.open.pop()
            if self.open:
                self.open[-1].parts.append(e)
                self.open[-1].holds |= e.holds

    def _find(self, tags: set[str], until: set[str]) -> int:
        for i in range(len(self.open) - 1, -1, -1):
            if self.open[i].tag in tags:
                return i
            if self.open[i].tag in until:
                return -1
        return -1

    def _read(self, source: str) -> None:
        at, n = 0, len(source)
        while at < n:
            m = MARKUP.search(source, at)
            if not m:
                self.text.append(entities.unescape(source[at:]))
                break
            if m.start() > at:
                self.text.append(entities.unescape(source[at : m.start()]))
            at = m.end()
            if not m[2]:
                continue
            tag = m[2].lower()
            if m[1]:
                self._end(tag)
                continue
            attrs_text = m[3]
            if tag in RAW:
                if not attrs_text.rstrip().endswith("/"):
                    close = re.compile(rf"</{re.escape(tag)}\s*>", re.I).search(source, at)
                    at = close.end() if close else n
                continue
            if tag in VOID:
                if tag == "hr":
                    self._flush()
                elif tag in ("br", "wbr"):
                    self.text.append(" " if tag == "br" else "")
                continue
            self._start(tag, attrs_text)
        self._close(0)
        self._flush()

    def _start(self, tag: str, attrs_text: str) -> None:
        if tag in BLOCK:
            self._flush()
            if (i := self._find({"p"}, BLOCK - {"p"})) >= 0:
                self._close(i)
            if tag in CLOSES and (i := self._find(*CLOSES[tag])) >= 0:
                self._close(i)
            if re.fullmatch("h[1-6]", tag) and self.open and re.fullmatch("h[1-6]", self.open[-1].tag):
                self._close(len(self.open) - 1)
        elif tag == "option" and self.open and self.open[-1].tag == "option":
            self._close(len(self.open) - 1)
        attrs = _attributes(attrs_text)
        within = bool(self.open) and (self.open[-1].inside or self.open[-1].within)
        off, named = _furniture(tag, attrs, within), not within and _named(tag, attrs)
        inside = not off and not named and (tag in ("article", "main") or attrs.get("role") in ("main", "article"))
        if within and tag == "article" and _named(tag, attrs):
            off = True  # an article in an article, of another kind: a reader's comment
        e = Element(tag, off, named, inside, within, f"{tag} {attrs.get('class', '')}")
        if inside and not any(x.off for x in self.open):
            self.has_article = True
        self.open.append(e)
        self.elements.append(e)

    def _end(self, tag: str) -> None:
        if tag in BLOCK:
            self._flush()
            i = self._find({tag}, {"td", "th", "table"} - {tag} if tag not in ("table", "tr", "tbody", "thead", "tfoot", "html", "body", "article", "main") else set())
        else:
            i = self._find({tag}, BLOCK)
        if i >= 0:
            self._close(i)

    def _hashes(self, e: Element) -> list[int]:
        """The hashes by which ``e`` may be a template."""
        if e.holds or e.tag not in BLOCK or e.tag in ("html", "body") or not e.parts or e.within and e.tag in LEAF:
            return []
        known = e.hashes() if self.has_article and not e.within else e.hashes()[:1]
        return [int.from_bytes(h, "big", signed=True) for h in known]

    def candidates(self) -> set[int]:
        """Hashes of the subtrees with kept text that may be templates."""
        return {h for e in {e for _, chain, _ in self.blocks for e in chain} for h in self._hashes(e)}

    def main(self, templates: frozenset[int] | set[int], counted: bool = False) -> str:
        """The text without templates; ``counted``: whether the host has the pages for them to be found."""
        kept: list[str] = []
        goes: dict[Element, bool] = {}
        for words, chain, inside in self.blocks:
            if not counted and self.has_article and not inside:
                continue
            for e in chain:
                if e not in goes:
                    goes[e] = e.named and not (counted and self.has_article) or bool(templates) and any(h in templates for h in self._hashes(e))
            if not any(goes[e] for e in chain):
                kept.append(words)
        return "\n".join(kept)


def host_of(url: Column) -> Column:
    """The url's host in lower case without a leading www; empty if there is none."""
    return F.regexp_replace(F.lower(F.coalesce(F.try_parse_url(url, F.lit("HOST")), F.lit(""))), r"^www\.", "")


def page_subtrees(pages: DataFrame) -> DataFrame:
    """(host, body, key, found): per page the hashes that may be templates; ``body`` tells different pages of a host apart, ``key`` rows of one page."""

    def subtrees(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            bodies, found = [], []
            for source in batch.column("html"):
                page = Page(source.as_py() or "")
                body = _hash("", [b[0].encode("utf-8", "surrogatepass") for b in page.blocks if b[2] or not page.has_article])
                bodies.append(int.from_bytes(body, "big", signed=True))
                found.append(sorted(page.candidates()))
            yield pa.RecordBatch.from_arrays([batch.column("host"), batch.column("key"), pa.array(bodies, pa.int64()), pa.array(found, pa.list_(pa.int64()))], names=["host", "key", "body", "found"])

    named = pages.select(host_of(F.col("url")).alias("host"), page_key().alias("key"), "html").where("host <> ''")
    return named.mapInArrow(subtrees, "host string, key struct<x: bigint, y: bigint>, body bigint, found array<bigint>")


def page_key() -> Column:
    return F.struct(F.xxhash64("url", "html").alias("x"), F.xxhash64(F.lit(1), "url", "html").alias("y"))


def deleted_subtrees(pages: DataFrame) -> tuple[DataFrame, DataFrame]:
    """((key, templates): the templates on each page that has some; (host): hosts with enough different pages to count on)."""
    read = cut(page_subtrees(pages))
    hosts = read.select("host", "body").distinct().groupBy("host").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= LEAST_PAGES).select("host")
    on = read.select("host", "body", F.explode("found").alias("subtree")).distinct().groupBy("host", "subtree").agg(F.count(F.lit(1)).alias("n"))
    recurring = small(cut(on.where(F.col("n") >= LEAST_PAGES).select("host", "subtree")), MOST_ROWS)
    hits = read.select("host", "key", F.explode("found").alias("subtree")).join(recurring, ["host", "subtree"])
    hits = cut(hits.groupBy("key").agg(F.collect_set("subtree").alias("templates")))
    few = (hits.agg(F.sum(F.size("templates"))).first()[0] or 0) <= MOST_ROWS
    return F.broadcast(hits) if few else hits, small(cut(hosts), MOST_ROWS)


def main_text(pages: DataFrame) -> DataFrame:
    """(page_id, url, text, n_chars) for every row of ``pages``."""
    templates, hosts = deleted_subtrees(pages)

    def extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = zip(batch.column("html"), batch.column("templates"), batch.column("counted"), strict=True)
            texts = [Page(h.as_py() or "").main(set(t.as_py() or ()), c.as_py()) for h, t, c in rows]
            sizes = pa.array([len(t) for t in texts], pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column("page_id"), batch.column("url"), pa.array(texts, pa.string()), sizes], names=["page_id", "url", "text", "n_chars"])

    kind = dict(pages.dtypes)["page_id"]
    placed = pages.select("page_id", "url", "html", host_of(F.col("url")).alias("host"), page_key().alias("key"))
    placed = placed.join(hosts.withColumn("counted", F.lit(True)), "host", "left").join(templates, "key", "left")
    both = placed.select("page_id", "url", "html", "templates", F.coalesce("counted", F.lit(False)).alias("counted"))
    return both.mapInArrow(extract, f"page_id {kind}, url string, text string, n_chars bigint")


def op3_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return main_text(table(spark, sf_dir, "pages"))
