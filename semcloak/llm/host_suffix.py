"""Main text of web pages by host suffix arrays, with markup for what repetition cannot tell.

Every page becomes a stream of blocks (text between block-level tags) with a role read from the markup: *body*
(inside an article or main element), *frame* (menus, headers, footers, sidebars, notices, adverts, forms, reader
comments, hidden parts), *hint* (inside an article, in an element whose class or id hints at one of those) or *plain*. The
token streams of one host's pages are concatenated, with marks at block ends and
a mark of its own at each page's end; a suffix array sorted to DEPTH tokens brings equal substrings together, and
every token inside a substring of DEPTH tokens or more that stands in two different page contents is *covered*.

Covered text outside a marked article is boilerplate and goes, unique text stays; markup decides the two cases in
which that is wrong: frame blocks that happen to be unique (adverts, comments, menus of one page) go, and body blocks stay where
covered, since quotations and copies of articles repeat without being boilerplate. So: frame blocks go; where a page has body blocks
with text, they are the article, and plain blocks beside them go; elsewhere a plain block that is mostly covered goes, and of
the others covered runs go and unique runs stay; a hint block goes if it is mostly covered or too short for the array to
judge (under DEPTH words). Pages with equal streams count as one content, so that copies do not cover each other.

A host of more than SHARD_BYTES of html is cut by the hash of its pages into shards of about that size, so no group grows
with a host. Each shard has its own suffix array, whose distinct substrings of DEPTH tokens meet those of the host's other
shards by a 64-bit hash, so what is covered does not depend on the cut. Only substrings asked for by a page whose text
depends on them leave their shard; a host without such a page needs no array.

Cases: null or empty html: empty text; null url: a host of its own; broken markup (unclosed or crossed tags, quotes inside unquoted
values, a tag cut off at the end) closes at the enclosing block; very long pages are read whole; a page repeated row by row yields a row each; null ids stay; extra columns are ignored.
"""

from __future__ import annotations

import hashlib
import html
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from semcloak.llm import bytescan as bs
from semcloak.llm.common import table
from semcloak.llm.idfilter import IdFilter
from semcloak.runtime import drop, materialise

DEPTH = 8
SHARD_BYTES = 4 << 20
BODY, FRAME, PLAIN, HINT = 0, 1, 2, 3

_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*>|<(/?)([a-zA-Z][^\s/>]*)((?:=\s*+(?:\"[^\"]*\"|'[^']*')|[^>])*+)>|</?[a-zA-Z][^>]*\Z", re.S)
_ATTR = re.compile(r"([a-zA-Z_:][-\w:.]*)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>][^\s>]*)))?")
_RAW = {"script", "style", "textarea", "title", "noscript", "iframe", "template", "noembed", "noframes", "xmp"}
_GONE = {"head", "svg", "math", "select", "button", "object", "canvas", "audio", "video", "map", "datalist"}
_VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "param", "source", "track", "wbr"}
_INLINE = {"a", "abbr", "acronym", "b", "bdi", "bdo", "big", "cite", "code", "data", "del", "dfn", "em", "font", "i", "ins", "kbd", "label", "mark", "q", "ruby", "rt", "rp", "s", "samp", "small", "span", "strike", "strong", "sub", "sup", "time", "tt", "u", "var", "wbr", "img"}
_FRAME_TAGS = {"nav", "footer", "aside", "form", "dialog", "menu", "fieldset"}
_CLOSES_P = {"address", "article", "aside", "blockquote", "div", "dl", "fieldset", "footer", "form", "h1", "h2", "h3", "h4", "h5", "h6", "header", "hr", "main", "nav", "ol", "p", "pre", "section", "table", "ul"}
_FRAME_ROLES = {"navigation", "banner", "contentinfo", "complementary", "search", "menu", "menubar", "dialog", "alert", "alertdialog", "form"}
_LAYOUT = {"nav", "navbar", "navigation", "menu", "header", "masthead", "footer", "sidebar", "aside", "breadcrumb", "breadcrumbs", "toolbar", "topbar", "pagination", "pager", "widget", "toc"}
_EXTRA = {
    "ad", "ads", "adv", "advert", "adverts", "advertisement", "advertising", "adsense", "sponsor", "sponsored", "promo", "promotion", "banner", "cookie", "cookies", "notice", "notices", "consent", "gdpr", "alert", "popup", "modal",
    "overlay", "comment", "comments", "commentlist", "disqus", "respond", "replies", "social", "share", "sharing", "related", "recommended", "newsletter", "subscribe", "subscription", "signup", "login", "search", "skip",
}
_GENERIC = {"area", "bar", "block", "box", "button", "buttons", "container", "content", "form", "group", "icons", "inner", "item", "items", "label", "link", "links", "list", "panel", "post", "posts", "section", "site", "slot", "text", "thread", "title", "unit", "wrap", "wrapper"}
_HOLDERS = {"article", "aside", "div", "dl", "fieldset", "ol", "section", "table", "ul"}
_SPLIT = re.compile(r"[-_\s]+")


def _marks(name: str) -> set[str]:
    """Which of the telling words a class or id name stands for."""
    parts = _SPLIT.split(name.lower())
    if parts[0] in ("has", "with", "no", "without", "is"):
        return set()
    return {p for p in (parts[0], parts[-1], name.lower()) if p in _LAYOUT or p in _EXTRA}


def _hints(name: str) -> bool:
    """Whether a class or id name inside an article hints at something beside it: its head word does, or all its words do."""
    parts = [p for p in _SPLIT.split(name.lower()) if p]
    tells = [p in _LAYOUT or p in _EXTRA for p in parts]
    return bool(parts) and bool(_marks(name)) and (tells[-1] or all(t or p in _GENERIC for t, p in zip(tells, parts, strict=True)))


def _role(tag: str, attrs: str, outer: tuple[int, bool]) -> tuple[int, bool]:
    """(role, whether an article element may still turn it into body) inside an element."""
    role, soft = outer
    if role == FRAME and not soft:
        return outer
    found: dict[str, str] = {}
    if attrs:
        for m in _ATTR.finditer(attrs):
            found.setdefault(m[1].lower(), m[2] or m[3] or m[4] or "")
    if tag in _FRAME_TAGS or "hidden" in found or found.get("aria-hidden") == "true" or found.get("role", "").lower() in _FRAME_ROLES or re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", found.get("style", "")):
        return FRAME, False
    names = [n for key in ("class", "id") for n in found.get(key, "").split()] if tag not in ("html", "body") else []
    if role in (BODY, HINT):
        if tag in _HOLDERS and any(n.lower() in _LAYOUT or n.lower() in _EXTRA for n in names):
            return FRAME, False
        # a heading's id is an anchor within the article
        return (HINT, False) if any(_hints(n) for n in (found.get("class", "").split() if tag not in _HOLDERS else names)) else outer
    told = {t for n in names for t in _marks(n)}
    if told & _EXTRA:
        return FRAME, False
    if tag in ("article", "main") or found.get("role", "").lower() in ("main", "article") or "articlebody" in found.get("itemprop", "").lower():
        return BODY, False
    if tag == "header" or told:
        return FRAME, True
    return outer


def page_blocks(page: str | None) -> tuple[list[str], list[int]]:
    """Texts and roles of a page's blocks, in page order; white space made one blank, references decoded."""
    texts: list[str] = []
    roles: list[int] = []
    if not page:
        return texts, roles
    stack: list[tuple[str, tuple[int, bool]]] = [("", (PLAIN, False))]
    held: list[str] = []
    at, gone = 0, 0

    def close() -> None:
        if held:
            text = " ".join(html.unescape("".join(held)).split())
            if text:
                texts.append(text)
                roles.append(stack[-1][1][0])
            held.clear()

    n = len(page)
    while at < n:
        m = _TOKEN.search(page, at)
        if not gone and (m.start() if m else n) > at:
            held.append(page[at : m.start() if m else n])
        if not m:
            break
        at = m.end()
        if m[2] is None:
            continue
        tag, closing = m[2].lower(), bool(m[1])
        if tag in _VOID:
            if not gone:
                if tag == "hr":
                    close()
                elif tag in ("br", "img", "embed"):
                    held.append(" ")
            continue
        if not closing and tag in _RAW:
            end = re.compile(rf"</{re.escape(tag)}\s*>?", re.I).search(page, at)
            at = end.end() if end else n
            if not gone and tag not in ("noscript",) and tag not in _INLINE:
                held.append(" ")
            continue
        if tag in _GONE:
            gone = max(0, gone + (-1 if closing else 0 if m[3].endswith("/") else 1))
            if tag == "head" and closing:
                gone = 0
            if not gone:
                held.append(" ")
            continue
        if gone:
            if tag in ("body", "article", "main"):
                gone = 0  # an unclosed part cannot swallow the page
            else:
                continue
        inline = tag in _INLINE
        if not inline:
            close()
        if closing:
            for k in range(len(stack) - 1, 0, -1):
                if stack[k][0] == tag:
                    if inline and held and stack[-1][1][0] != stack[k - 1][1][0]:
                        close()
                    del stack[k:]
                    break
                if inline and stack[k][0] not in _INLINE:
                    break
        elif not m[3].endswith("/"):
            if tag in _CLOSES_P or tag in ("li", "dt", "dd", "tr", "td", "th", "option"):
                for k in range(len(stack) - 1, 0, -1):
                    open_ = stack[k][0]
                    if open_ == "p" and tag in _CLOSES_P or open_ == tag and tag in ("li", "tr", "td", "th", "dt", "dd"):
                        del stack[k:]
                        break
                    if open_ not in _INLINE and open_ != "p":
                        break
            inner = _role(tag, m[3], stack[-1][1])
            if inline and inner[0] != stack[-1][1][0]:
                close()
            stack.append((tag, inner))
    close()
    return texts, roles


def suffix_order(tokens: np.ndarray, depth: int = DEPTH) -> tuple[np.ndarray, np.ndarray]:
    """(suffix array, rank of each suffix) with suffixes compared by their first ``depth`` tokens, by prefix doubling."""
    rank = np.unique(tokens, return_inverse=True)[1].astype(np.int64)
    have = 1
    while have < depth:
        step = min(have, depth - have)
        after = np.full(len(rank), -1, np.int64)
        if step < len(rank):
            after[:-step] = rank[step:]
        rank = np.unique(rank * (len(rank) + 1) + after + 1, return_inverse=True)[1].astype(np.int64)
        have += step
    return np.argsort(rank, kind="stable"), rank


def covered_tokens(tokens: np.ndarray, content: np.ndarray, depth: int = DEPTH) -> np.ndarray:
    """Mask of the tokens inside a substring of ``depth`` tokens that stands in two different contents."""
    n = len(tokens)
    if n < depth:
        return np.zeros(n, bool)
    order, rank = suffix_order(tokens, depth)
    owner = content[order]
    same = rank[order][1:] == rank[order][:-1]
    group = np.append(0, np.cumsum(~same))
    low, high = np.full(group[-1] + 1, np.iinfo(np.int64).max), np.full(group[-1] + 1, -1)
    np.minimum.at(low, group, owner)
    np.maximum.at(high, group, owner)
    begins = np.zeros(n, bool)
    begins[order] = (low < high)[group]
    return _spread(np.flatnonzero(begins), n, depth)


class Stream:
    """Tokens of some pages: the words of their blocks, a mark after every block and one of its own at each page's end."""

    def __init__(self, pages: list[tuple[list[str], list[int]]]):
        blocks = [b for texts, _ in pages for b in texts]
        n_blocks = np.array([len(t) for t, _ in pages], np.int64)
        buf, bounds, _ = bs.text_buffers(pa.array(blocks, pa.large_string()))
        hashes, self.count = [], np.zeros(len(blocks), np.int64)
        for i, j in bs.row_chunks(bounds):
            w = bs.Words(buf, bounds, i, j, bs.SPACE_SEPARATED)
            hashes.append(w.hash)
            self.count[i:j] = w.counts()
        words = np.concatenate(hashes) if hashes else np.zeros(0, np.uint64)
        self.role = np.array([r for _, roles in pages for r in roles], np.int64)
        self.block_page = np.repeat(np.arange(len(pages)), n_blocks)
        self.first_block = np.concatenate([[0], np.cumsum(n_blocks)])
        word_block = np.repeat(np.arange(len(blocks)), self.count)
        self.tokens = np.zeros(len(words) + len(blocks), np.uint64)
        self.of_block = np.zeros(len(self.tokens), np.int64)
        self.at = np.arange(len(words)) + word_block
        self.tokens[self.at], self.of_block[self.at] = words, word_block
        marks = np.cumsum(self.count) + np.arange(len(blocks))
        last = np.append(self.block_page[1:] != self.block_page[:-1], True) if len(blocks) else np.zeros(0, bool)
        self.tokens[marks] = np.where(last, np.arange(len(blocks), dtype=np.uint64) + np.uint64(2), np.uint64(1))
        self.of_block[marks] = np.arange(len(blocks))
        self.page = self.block_page[self.of_block] if len(blocks) else np.zeros(0, np.int64)
        self.begin = np.searchsorted(self.page, np.arange(len(pages) + 1))  # first token of each page

    def windows(self, depth: int = DEPTH) -> tuple[np.ndarray, np.ndarray]:
        """(position, hash) of every run of ``depth`` tokens inside one page; the hash is the same in every stream."""
        n = len(self.tokens) - depth + 1
        if n <= 0:
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        h = np.zeros(n, np.uint64)
        for t in range(depth):
            h = h * np.uint64(0xD6E8FEB86659FD93) + self.tokens[t : n + t]
        at = np.flatnonzero(np.arange(n) + depth < self.begin[self.page[:n] + 1])  # before the page's mark
        return at, bs.mix(h[at]).view(np.int64)

    def covered_words(self, mask: np.ndarray) -> list[np.ndarray]:
        """For each block, which of its words are in ``mask``."""
        return np.split(mask[self.at], np.cumsum(self.count)[:-1]) if len(self.count) else []


def _spread(begins: np.ndarray, n: int, depth: int = DEPTH) -> np.ndarray:
    """Mask of n tokens: those in the windows that begin at ``begins``."""
    edge = np.zeros(n + 1, np.int64)
    np.add.at(edge, begins, 1)
    np.add.at(edge, np.minimum(begins + depth, n), -1)
    return np.cumsum(edge[:-1]) > 0


def _stays(text: str, role: int, marked: bool, covered: np.ndarray) -> str:
    """What stays of a block; ``marked``: its page has an article; ``covered``: which of its words are."""
    if role == BODY:
        return text
    mostly = 2 * int(covered.sum()) > len(covered)
    if role == FRAME or mostly or role == PLAIN and marked or role == HINT and len(covered) < DEPTH:
        return ""
    if role == HINT or not covered.any():
        return text
    return " ".join(w for w, c in zip(text.split(" "), covered, strict=True) if not c)


def article_text(texts: list[str], roles: list[int], covered: list[np.ndarray]) -> str:
    """A page's text from its blocks, their roles and the covered words of each."""
    marked = BODY in roles
    return "\n".join(kept for t, r, c in zip(texts, roles, covered, strict=True) if (kept := _stays(t, r, marked, c)))


def block_counts(pages: list[tuple[list[str], list[int]]]) -> dict[tuple[int, bool], int]:
    """Number of blocks by role and whether mostly covered, over the distinct pages of one host."""
    distinct = list({tuple(t): (t, r) for t, r in pages}.values())
    s = Stream(distinct)
    out: dict[tuple[int, bool], int] = {}
    for role, c in zip(s.role.tolist(), s.covered_words(covered_tokens(s.tokens, s.page)), strict=True):
        key = role, 2 * int(c.sum()) > len(c)
        out[key] = out.get(key, 0) + 1
    return out


def unique_text(pages: list[tuple[list[str], list[int]]]) -> list[str]:
    """The article text of each page of one host."""
    s = Stream(pages)
    # pages with equal streams are one content; only one of them enters the array
    first: dict[tuple, int] = {}
    content = [first.setdefault(tuple(t), k) for k, (t, _) in enumerate(pages)]
    stands = np.array([content[p] == p for p in range(len(pages))], bool)
    use = stands[s.page]
    mask = np.zeros(len(s.tokens), bool)
    mask[use] = covered_tokens(s.tokens[use], s.page[use])
    covered = s.covered_words(mask)
    return [article_text(texts, roles, covered[s.first_block[content[p]] : s.first_block[content[p] + 1]]) for p, (texts, roles) in enumerate(pages)]


def _undecided(roles: list[int]) -> bool:
    """Whether a page's text depends on what other pages repeat."""
    return HINT in roles or BODY not in roles and PLAIN in roles


def _content(texts: list[str]) -> int:
    return int.from_bytes(hashlib.blake2b("\n".join(texts).encode(), digest_size=8).digest(), "little", signed=True)


_NONE = np.zeros(0, bool)
_PARSED = "page_id long, url string, host string, shard long, texts array<string>, roles array<tinyint>"


def _parse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    schema = pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("host", pa.string()), ("shard", pa.int64()), ("texts", pa.list_(pa.string())), ("roles", pa.list_(pa.int8()))])
    for batch in batches:
        for i in range(0, batch.num_rows, 256):
            part = batch.slice(i, 256)
            got = [page_blocks(h) for h in part.column("html").to_pylist()]
            yield bs.to_batches(schema, {"page_id": part.column("page_id"), "url": part.column("url"), "host": part.column("host"), "shard": part.column("shard"), "texts": [t for t, _ in got], "roles": [r for _, r in got]})


def _decide(group: pa.Table) -> pa.Table:
    pages = list(zip(group.column("texts").to_pylist(), group.column("roles").to_pylist(), strict=True))
    text = unique_text(pages)
    return pa.table({"page_id": group.column("page_id"), "url": group.column("url"), "text": pa.array(text, pa.string()), "n_chars": pa.array([len(t) for t in text], pa.int64())})


_TEXT = "page_id long, url string, text string, n_chars long"
_TEXT_ARROW = pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("text", pa.string()), ("n_chars", pa.int64())])
_OPEN = "page_id long, url string, host string, content long, texts array<string>, roles array<tinyint>, at array<int>, hashes array<long>"
_OPEN_ARROW = pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("host", pa.string()), ("content", pa.int64()), ("texts", pa.list_(pa.string())), ("roles", pa.list_(pa.int8())), ("at", pa.list_(pa.int32())), ("hashes", pa.list_(pa.int64()))])


def _settled(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Texts of the pages that need no other page."""
    for batch in batches:
        for i in range(0, batch.num_rows, 256):
            part = batch.slice(i, 256)
            got = [page_blocks(h) for h in part.column("html").to_pylist()]
            mine = [k for k, (_, roles) in enumerate(got) if not _undecided(roles)]
            text = [article_text(*got[k], [_NONE] * len(got[k][0])) for k in mine]
            some = part.take(pa.array(mine, pa.int64()))
            yield bs.to_batches(_TEXT_ARROW, {"page_id": some.column("page_id"), "url": some.column("url"), "text": text, "n_chars": [len(t) for t in text]})


def _open_pages(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The other pages, with the windows that touch a plain or hint block: position in the page's stream and hash."""
    for batch in batches:
        for i in range(0, batch.num_rows, 256):
            part = batch.slice(i, 256)
            got = [page_blocks(h) for h in part.column("html").to_pylist()]
            mine = [k for k, (_, roles) in enumerate(got) if _undecided(roles)]
            if not mine:
                continue
            s = Stream([got[k] for k in mine])
            at, h = s.windows()
            plain = np.append(0, np.cumsum(s.role[s.of_block] >= PLAIN))
            tells = plain[at + DEPTH] > plain[at]
            at, h = at[tells], h[tells]
            page = s.page[at]
            n = np.bincount(page, minlength=len(mine))
            some = part.take(pa.array(mine, pa.int64()))
            yield bs.to_batches(
                _OPEN_ARROW,
                {
                    "page_id": some.column("page_id"), "url": some.column("url"), "host": some.column("host"), "content": [_content(got[k][0]) for k in mine], "texts": [got[k][0] for k in mine], "roles": [got[k][1] for k in mine],
                    "at": bs.list_array(at - s.begin[page], n, pa.int32()), "hashes": bs.list_array(h, n, pa.int64()),
                },
            )


def _shard_windows(asked: IdFilter):
    """One row for each distinct window of a shard that may be asked for, with its least and greatest content."""

    def run(group: pa.Table) -> pa.Table:
        first = {_content(t): (t, r) for t, r in zip(group.column("texts").to_pylist(), group.column("roles").to_pylist(), strict=True)}
        s = Stream(list(first.values()))
        rank = suffix_order(s.tokens)[1] if len(s.tokens) else np.zeros(0, np.int64)
        at, h = s.windows()
        maybe = asked.maybe(pa.array(h)) if len(h) else np.zeros(0, bool)
        at, h = at[maybe], h[maybe]
        owner = np.array(list(first), np.int64)[s.page[at]]
        _, one, of = np.unique(rank[at], return_index=True, return_inverse=True)
        low, high = owner[one], owner[one]
        np.minimum.at(low, of, owner)
        np.maximum.at(high, of, owner)
        return pa.table({"host": pa.array([group.column("host")[0].as_py()] * len(one), pa.string()), "hash": h[one], "low": low, "high": high})

    return run


def _close(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Texts of open pages from the beginnings of their covered windows."""
    for batch in batches:
        for i in range(0, batch.num_rows, 256):
            part = batch.slice(i, 256)
            pages = list(zip(part.column("texts").to_pylist(), part.column("roles").to_pylist(), strict=True))
            s = Stream(pages)
            begins = [np.array(b or [], np.int64) + s.begin[k] for k, b in enumerate(part.column("begins").to_pylist())]
            covered = s.covered_words(_spread(np.concatenate(begins), len(s.tokens)))
            text = [article_text(t, r, covered[s.first_block[k] : s.first_block[k + 1]]) for k, (t, r) in enumerate(pages)]
            yield bs.to_batches(_TEXT_ARROW, {"page_id": part.column("page_id"), "url": part.column("url"), "text": text, "n_chars": [len(t) for t in text]})


def _across_shards(dealt: DataFrame) -> DataFrame:
    """Texts of the pages of hosts of more than one shard, as if each host had a single suffix array.

    A window is covered where it stands in two contents of the host, whichever their shards: each shard's suffix array
    gives its distinct windows with their least and greatest content, and these meet by (host, hash).
    """
    settled = dealt.mapInArrow(_settled, _TEXT)
    open_ = materialise(dealt.mapInArrow(_open_pages, _OPEN), "open_pages")
    if open_.isEmpty():
        return settled
    once = open_.groupBy("host", "content").agg(F.first(F.struct("at", "hashes")).alias("w"))
    asked = materialise(once.select("host", "content", F.explode(F.arrays_zip("w.at", "w.hashes")).alias("w")).select("host", "content", F.col("w.at").alias("at"), F.col("w.hashes").alias("hash")), "asked")
    parsed = dealt.mapInArrow(_parse, _PARSED)
    found = parsed.groupBy("host", "shard").applyInArrow(_shard_windows(IdFilter.of(asked, "hash")), "host string, hash long, low long, high long")
    repeats = materialise(found.groupBy("host", "hash").agg(F.min("low").alias("low"), F.max("high").alias("high")).where("low < high").select("host", "hash"), "repeats")
    begins = materialise(asked.join(repeats, ["host", "hash"]).groupBy("host", "content").agg(F.collect_list("at").alias("begins")), "begins")
    drop(asked, repeats)
    return settled.unionByName(open_.drop("at", "hashes").join(begins, ["host", "content"], "left").mapInArrow(_close, _TEXT))


def extract(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """(page_id, url, text, n_chars) of every row of ``pages``."""
    host = F.coalesce(F.lower(F.regexp_extract(F.col(url_col).cast("string"), r"^[a-zA-Z][a-zA-Z0-9+.-]*://(?:[^/@?#]*@)?([^/:?#]+)", 1)), F.lit(""))
    base = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).cast("string").alias("url"), F.col(html_col).cast("string").alias("html"), host.alias("host"))
    large = materialise(base.groupBy("host").agg(F.sum(F.length("html")).alias("size")).where(F.col("size") > SHARD_BYTES).select("host", F.ceil(F.col("size") / SHARD_BYTES).alias("shards")), "hosts")
    n_large = large.count()
    # hosts above one shard: each has SHARD_BYTES of html at least, so their number is bounded by the input's size / 4 MB
    side = F.broadcast(large) if n_large <= 100_000 else large
    whole = base.join(side, "host", "left_anti").withColumn("shard", F.lit(0).cast("long")) if n_large else base.withColumn("shard", F.lit(0).cast("long"))
    out = whole.mapInArrow(_parse, _PARSED).groupBy("host", "shard").applyInArrow(_decide, _TEXT)
    if not n_large:
        return out
    dealt = base.join(side, "host").withColumn("shard", F.pmod(F.xxhash64("page_id", "url"), F.col("shards"))).drop("shards")
    return out.unionByName(_across_shards(dealt))


def op1_host_suffix(spark, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages"))
