"""Main text of web pages by site template removal (operator 7).

First pass: every page is parsed into element subtrees; each distinct subtree of a page is hashed (tag, class, text, children) and counted once per
host. Subtrees that recur on at least ``MIN_PAGES`` pages and a share of the host's pages are its template: ``MIN_SHARE`` outside articles, ``STRONG_SHARE``
inside them. A host keeps at most (subtrees per page / share) of them. Counts are summed per task before the shuffle, and stored once.

Second pass: template subtrees are deleted, then what marks itself as page furniture by tag, role, class or id (menus, headers, footers,
sidebars, notices, adverts, forms, scripts, styles, comments; a class or id counts only if all its words are such marks or neutral ones). If a page has
articles (or else a main element), only these are read. What holds an article is never deleted. Inside one, only containers (``WRAPS``) are, and only if
they hold at most half of its text: a paragraph that many articles share is still text, and so are pages that are alike as a whole.
Templates are broadcast if they are few (their number is checked); else they are dealt with the pages by host and salt, once per group.

Blocks are the runs of text between block elements; character references are decoded, white space becomes one space, empty blocks vanish, blocks
are joined by an empty line in page order.

Cases: null html is empty; null or odd urls share the host ''; pages without text give ''; unclosed elements end with their parent or
the page; rows that repeat a page are rows like any other; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import html as charrefs
import re
from collections.abc import Iterable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import slices, written

MIN_PAGES = 10
MIN_SHARE = 0.1
#: Template hashes (8 bytes each) that are broadcast at most; beyond it pages are dealt by host and salt.
STRONG_SHARE = 0.5
BROADCAST_HASHES = 200_000
SALTS = 32

# Element names and marks of page furniture.
VOID = set("area base br col embed hr img input link meta param source track wbr".split())
BLOCK = set("address article aside blockquote body caption center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html li main menu nav ol p pre section summary table tbody tfoot thead tr td th ul".split())
DROP = set("head script style noscript template svg math canvas iframe object embed audio video map nav footer aside form button select textarea label input fieldset menu dialog title".split())
ROLES = set("navigation banner complementary contentinfo search form dialog alert alertdialog menu menubar".split())
MARKS = set(
    "ad ads adv advert adverts advertisement advertising sponsor sponsored promo promotion banner cookie cookies consent gdpr notice notices popup modal overlay sidebar sidebars aside nav navbar navigation menu menus breadcrumb breadcrumbs "
    "footer foot masthead comment comments reply replies disqus respond share sharing social related recommended newsletter subscribe subscription signup login search widget widgets pagination pager toolbar skip".split()
)
# Words that say nothing by themselves beside a mark ("site-footer", "comment-list").
NEUTRAL = set("site page top bottom left right box bar list item items link links wrapper wrap container inner outer block section area slot unit global primary secondary form button buttons icon icons title text header the my user users reader readers post main fixed sticky small large big mini".split())
# Containers that may be deleted inside an article.
WRAPS = set("div section ul ol dl table figure details header span center hgroup".split())
CLOSES_P = BLOCK - {"td", "th", "tr", "tbody", "thead", "tfoot", "caption", "body", "html"}
# Start tags that end an open element of these names (up to the nearest container).
ENDS = {"li": ({"li"}, {"ul", "ol", "menu"}), "dt": ({"dt", "dd"}, {"dl"}), "dd": ({"dt", "dd"}, {"dl"}), "tr": ({"tr"}, {"table"}), "td": ({"td", "th"}, {"tr", "table"}), "th": ({"td", "th"}, {"tr", "table"}), "option": ({"option"}, {"select"})}
STOPS_P = set("article aside blockquote body div section main header footer nav form td th li table dialog figure html".split())

_TOKEN = re.compile(
    r"<!--.*?(?:-->|\Z)|<(script|style|textarea|title|noscript|iframe)\b([^>]*)>(.*?)(?:</\1\s*>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)>|<[!?][^>]*>",
    re.S | re.I,
)
_ATTR = re.compile(r"([^\s=/\"'>]+)(?:\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s\"'>]+))?")
_SPLIT = re.compile(r"[^a-z0-9]+")
_CAMEL = re.compile(r"(?<=[a-z])(?=[A-Z])")


@lru_cache(4096)
def _marked(name: str) -> bool:
    """Whether a class or id names page furniture: a mark, and nothing but marks, neutral words and numbers."""
    words = [w for w in _SPLIT.split(_CAMEL.sub("-", name).lower()) if w and not w.isdigit()]
    words = [w.rstrip("0123456789") for w in words]
    return any(w in MARKS for w in words) and all(w in MARKS or w in NEUTRAL for w in words)


class Element:
    __slots__ = ("drop", "key", "kids", "kind", "tag")

    def __init__(self, tag: str, attrs: str = ""):
        self.tag, self.kids, self.key = tag, [], ""
        self.kind = ""
        self.drop = tag in DROP
        if attrs and not attrs.isspace():
            got = {k.lower(): (v or "").strip("\"'") for k, v in _ATTR.findall(attrs)}
            self.key = f"{got.get('class', '')} {got.get('id', '')}".strip()
            role = got.get("role", "").lower()
            self.drop |= role in ROLES or "hidden" in got or any(map(_marked, self.key.split()))
            if role in ("main", "article") or got.get("itemprop", "").lower() == "articlebody":
                self.kind = "main"
        if tag in ("article", "main"):
            self.kind = tag if not self.kind or tag == "article" else self.kind
        if tag in ("html", "body", "article", "main"):
            self.drop = self.drop and tag == "article"


def parse(source: str) -> Element:
    """A light tree: elements and strings; strings still hold character references."""
    root = Element("#root")
    path = [root]

    def pop_to(names: set[str], stops: set[str]) -> None:
        for i in range(len(path) - 1, 0, -1):
            if path[i].tag in names:
                del path[i:]
                return
            if path[i].tag in stops:
                return

    at = 0
    for m in _TOKEN.finditer(source):
        if m.start() > at:
            path[-1].kids.append(source[at : m.start()])
        at = m.end()
        raw, closing, tag = m[1], m[4], m[5]
        if raw:
            e = Element(raw.lower(), m[2])
            e.drop = True
            path[-1].kids.append(e)
        elif tag:
            tag = tag.lower()
            if closing:
                if tag not in VOID:
                    pop_to({tag}, set() if tag in STOPS_P else STOPS_P)
                continue
            if tag in CLOSES_P:
                pop_to({"p"}, STOPS_P)
            if tag in ENDS:
                pop_to(*ENDS[tag])
            e = Element(tag, m[6])
            path[-1].kids.append(e)
            if tag not in VOID and not m[6].rstrip().endswith("/"):
                path.append(e)
    if at < len(source):
        path[-1].kids.append(source[at:])
    return root


def _walk(root: Element) -> list[Element]:
    """All elements, parents first (no recursion: pages may nest deeply)."""
    out = [root]
    for e in out:
        out.extend(k for k in e.kids if isinstance(k, Element))
    return out


def _inside(order: list[Element]) -> set[int]:
    """ids of the elements within an article or main element."""
    inside: set[int] = set()
    for e in order:
        if e.kind or id(e) in inside:
            inside.update(id(k) for k in e.kids if isinstance(k, Element))
    return inside


def subtree_hashes(order: list[Element], inside: set[int]) -> tuple[dict[int, int], dict[int, int]]:
    """id of element -> 64-bit hash of its subtree, for those that a template may hold: outside of articles, and containers inside them."""
    made: dict[int, int] = {}
    held = set()  # is or holds an article
    for e in reversed(order):
        h = xxhash.xxh64(f"{e.tag}\0{e.key}")
        for k in e.kids:
            if isinstance(k, Element):
                h.update(made[id(k)].to_bytes(8, "little"))
            elif t := " ".join(k.split()):
                h.update(b"\1" + t.encode("utf-8", "replace"))
        made[id(e)] = h.intdigest()
        if e.kind or any(isinstance(k, Element) and id(k) in held for k in e.kids):
            held.add(id(e))
    free = [e for e in order if id(e) not in held]
    return {id(e): made[id(e)] for e in free if id(e) not in inside and e.tag not in _NEVER}, {id(e): made[id(e)] for e in free if id(e) in inside and e.tag in WRAPS}


def _deleted(order: list[Element], inside: set[int], template: frozenset[int], strong: frozenset[int]) -> set[int]:
    """ids of the elements that are template."""
    if not template and not strong:
        return set()
    out, within = subtree_hashes(order, inside)
    gone = {i for i, h in out.items() if h in template}
    hit = {i for i, h in within.items() if h in strong}
    if hit:
        size: dict[int, int] = {}
        for e in reversed(order):
            size[id(e)] = sum(size[id(k)] if isinstance(k, Element) else len("".join(k.split())) for k in e.kids)
        whole: dict[int, int] = {}  # text of the outermost article around an element
        for e in order:
            if e.kind or id(e) in whole:
                for k in e.kids:
                    if isinstance(k, Element):
                        whole[id(k)] = whole.get(id(e), size[id(e)])
        gone |= {i for i in hit if 2 * size[i] <= whole[i]}
    return gone


def main_text(source: str, template: frozenset[int] = frozenset(), strong: frozenset[int] = frozenset()) -> str:
    root = parse(source)
    order = _walk(root)
    inside = _inside(order)
    gone = _deleted(order, inside, template, strong)
    for e in order:
        if e.tag == "label" and id(e) in inside:  # part of the prose; those of forms go with the form
            e.drop = any(map(_marked, e.key.split()))

    def blocks_of(tops: list[Element]) -> list[str]:
        blocks, run = [], []

        def end() -> None:
            if text := " ".join(charrefs.unescape("".join(run)).split()):
                blocks.append(text)
            run.clear()

        for top in tops:
            todo: list = [top]
            end()
            while todo:
                x = todo.pop()
                if x is None:
                    end()
                elif isinstance(x, str):
                    run.append(x)
                elif id(x) in gone or (x.drop and x is not top) or (x.tag == "header" and not inside_of(x)):
                    if x.tag in BLOCK:
                        end()
                elif x.tag == "br":
                    run.append(" ")
                else:
                    if x.tag in BLOCK:
                        end()
                        todo.append(None)
                    todo.extend(reversed(x.kids))
            end()
        return blocks

    inside_of = lambda x: id(x) in inside
    shut: set[int] = set()  # within furniture
    for e in order:
        if id(e) in shut or e.drop or id(e) in gone:
            shut.update(id(k) for k in e.kids if isinstance(k, Element))
    open_ = lambda e: id(e) not in shut and not e.drop and id(e) not in gone
    for kinds in (("article",), ("main",)):
        nested: set[int] = set()
        tops = []
        for e in order:
            if id(e) in nested or (e.kind in kinds and open_(e)):
                if id(e) not in nested:
                    tops.append(e)
                nested.update(id(k) for k in e.kids if isinstance(k, Element))
        if tops:
            place = {id(e): i for i, e in enumerate(_preorder(root))}
            return "\n\n".join(blocks_of(sorted(tops, key=lambda e: place[id(e)])))
    return "\n\n".join(blocks_of([root]))


_NEVER = {"#root", "html", "head", "body", "br", "hr", "meta", "link"}


def _preorder(root: Element) -> Iterator[Element]:
    todo = [root]
    while todo:
        e = todo.pop()
        yield e
        todo.extend(k for k in reversed(e.kids) if isinstance(k, Element))


def _as_long(h: int) -> int:
    return h - (1 << 64) if h >> 63 else h


def _count(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    seen: dict[tuple[str, int | None, bool], int] = {}

    def flush() -> pa.RecordBatch:
        keys = list(seen)
        out = pa.RecordBatch.from_arrays([pa.array([k[0] for k in keys], pa.string()), pa.array([k[1] if k[1] is None else _as_long(k[1]) for k in keys], pa.int64()), pa.array([k[2] for k in keys], pa.bool_()), pa.array(list(seen.values()), pa.int64())], names=["host", "hash", "within", "n"])
        seen.clear()
        return out

    for batch in batches:
        for part in slices(batch, "html"):
            for host, source in zip(part.column("host").to_pylist(), part.column("html").to_pylist(), strict=True):
                order = _walk(parse(source or ""))
                out, within = subtree_hashes(order, _inside(order))
                for key in [(host, None, False), *((host, h, False) for h in set(out.values())), *((host, h, True) for h in set(within.values()))]:
                    seen[key] = seen.get(key, 0) + 1
            if len(seen) > 200_000:
                yield flush()
    yield flush()


_OUT = ["page_id", "url", "text", "n_chars"]
_OUT_DDL = "page_id long, url string, text string, n_chars long"


def _sets(hashes: list[int] | None, within: list[bool] | None) -> tuple[frozenset[int], frozenset[int]]:
    both = [(h & (1 << 64) - 1, w) for h, w in zip(hashes or (), within or (), strict=True)]
    return frozenset(h for h, w in both if not w), frozenset(h for h, w in both if w)


def _texts(part: pa.RecordBatch, rows: list[int], texts: list[str]) -> pa.RecordBatch:
    at = pa.array(rows, pa.int64())
    return pa.RecordBatch.from_arrays([part.column("page_id").take(at), part.column("url").take(at), pa.array(texts, pa.string()), pa.array(np.asarray([len(t) for t in texts], np.int64))], names=_OUT)


def _extract_known(known):
    """``known``: a broadcast of host -> (hashes, within). Each host's sets are made once per task."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        made: dict[str, tuple[frozenset[int], frozenset[int]]] = {}
        table = known.value
        for batch in batches:
            for part in slices(batch, "html"):
                texts = []
                for host, source in zip(part.column("host").to_pylist(), part.column("html").to_pylist(), strict=True):
                    if host not in made:
                        made[host] = _sets(*table.get(host, (None, None)))
                    texts.append(main_text(source or "", *made[host]))
                yield _texts(part, list(range(part.num_rows)), texts)

    return run


def _extract_dealt(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows come sorted by (host, salt, is_page): the templates of a host and salt stand before its pages."""
    now: tuple[frozenset[int], frozenset[int]] = (frozenset(), frozenset())
    at = None
    for batch in batches:
        for part in slices(batch, "html"):
            rows, texts = [], []
            cols = [part.column(c).to_pylist() for c in ("host", "salt", "is_page", "html", "hashes", "within")]
            for i, (host, salt, is_page, source, hashes, within) in enumerate(zip(*cols, strict=True)):
                if (host, salt) != at:
                    at, now = (host, salt), _sets(hashes, within)
                if is_page:
                    rows.append(i)
                    texts.append(main_text(source or "", *now))
            yield _texts(part, rows, texts)


def host_of(url):
    return F.lower(F.regexp_extract(F.coalesce(url, F.lit("")), r"^[a-zA-Z][a-zA-Z0-9+.-]*://([^/?#]*)", 1))


def templates(pages: DataFrame, min_pages: int = MIN_PAGES, min_share: float = MIN_SHARE, strong_share: float = STRONG_SHARE) -> DataFrame:
    """host, template (array of (hash, within): the subtrees that recur across the host's pages, outside and inside articles)."""
    counts = pages.select(host_of(F.col("url")).alias("host"), "html").mapInArrow(_count, "host string, hash long, within boolean, n long").groupBy("host", "hash", "within").agg(F.sum("n").alias("n"))
    counts = written(counts.where(f"hash is null or n >= {int(min_pages)}"), "subtrees")
    total = counts.where("hash is null").select("host", F.col("n").alias("all"))
    share = F.when(F.col("within"), F.lit(float(strong_share))).otherwise(F.lit(float(min_share)))
    often = counts.where("hash is not null").join(total, "host").where(F.col("n") >= F.col("all") * share)
    return often.groupBy("host").agg(F.sort_array(F.collect_list(F.struct("hash", "within"))).alias("template"))


def extract(pages: DataFrame, min_pages: int = MIN_PAGES, min_share: float = MIN_SHARE, strong_share: float = STRONG_SHARE) -> DataFrame:
    """page_id, url, text, n_chars of every row."""
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", "html", host_of(F.col("url")).alias("host"))
    known = written(templates(pages, min_pages, min_share, strong_share), "templates").select("host", F.col("template.hash").alias("hashes"), F.col("template.within").alias("within"))
    size = known.agg(F.coalesce(F.sum(F.size("hashes")), F.lit(0))).first()[0]
    if size <= BROADCAST_HASHES:  # at most so many hashes pass the driver
        table = pages.sparkSession.sparkContext.broadcast({r.host: (r.hashes, r.within) for r in known.collect()})
        return rows.mapInArrow(_extract_known(table), _OUT_DDL)
    salt = F.pmod(F.xxhash64("page_id", "url"), F.lit(SALTS)).cast("int")  # so that a hot host is no single task
    first = known.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1)))).withColumn("is_page", F.lit(False))
    dealt = first.unionByName(rows.withColumn("salt", salt).withColumn("is_page", F.lit(True)), allowMissingColumns=True)
    return dealt.repartition("host", "salt").sortWithinPartitions("host", "salt", "is_page").mapInArrow(_extract_dealt, _OUT_DDL)
