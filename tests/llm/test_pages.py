"""op1 against a plain form: repetition by sets of token windows, articles by the standard library's parser."""

import random
from collections import defaultdict
from html.parser import HTMLParser

import pytest

from semcloak.llm import host_suffix as hs

SF = "/root/testdata/sf0.001"


class Article(HTMLParser):
    """Blocks of the text inside article elements."""

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.depth, self.blocks, self.held = 0, [], ""

    def cut(self):
        if text := " ".join(self.held.split()):
            self.blocks.append(text)
        self.held = ""

    def handle_starttag(self, tag, attrs):
        if tag == "article":
            self.depth += 1
        elif tag == "br":
            self.held += " "
        elif tag in ("p", "h1", "h2", "h3", "li", "ul", "div", "footer"):
            self.cut()

    def handle_endtag(self, tag):
        if tag in ("p", "h1", "h2", "h3", "li", "ul", "div", "footer", "article"):
            self.cut()
        if tag == "article":
            self.depth -= 1

    def handle_data(self, data):
        if self.depth:
            self.held += data


def test_whole_query_against_the_standard_parser(spark):
    pages = spark.read.parquet(f"{SF}/pages.parquet").collect()
    got = {r.page_id: r for r in hs.op1_host_suffix(spark, SF).collect()}
    assert len(got) == len(pages)
    for p in pages:
        a = Article()
        a.feed(p.html or "")
        a.cut()
        assert got[p.page_id].text == "\n".join(a.blocks) and got[p.page_id].n_chars == len("\n".join(a.blocks)), p.page_id


def brute(pages):
    """Texts of one host's pages without marks: windows of DEPTH tokens as sets of tuples."""
    streams = [tuple(t for b in blocks for t in (*b.split(" "), None))[:-1] for blocks in pages]
    seen = defaultdict(set)
    for s in streams:
        for k in range(len(s) - hs.DEPTH + 1):
            seen[s[k : k + hs.DEPTH]].add(s)
    out = []
    for blocks, s in zip(pages, streams, strict=True):
        covered = [False] * len(s)
        for k in range(len(s) - hs.DEPTH + 1):
            if len(seen[s[k : k + hs.DEPTH]]) > 1:
                covered[k : k + hs.DEPTH] = [True] * hs.DEPTH
        at, kept = 0, []
        for b in blocks:
            words = b.split(" ")
            c = covered[at : at + len(words)]
            at += len(words) + 1
            if 2 * sum(c) <= len(words):
                kept.append(" ".join(w for w, x in zip(words, c, strict=True) if not x))
        out.append("\n".join(kept))
    return out


@pytest.mark.parametrize("shard", [hs.SHARD_BYTES, 1500])
def test_repetition_decides_unmarked_pages(spark, monkeypatch, shard):
    """Boilerplate on any few pages of a host goes at any size of the host; runs inside a block go, unique runs stay."""
    rng = random.Random(6)
    words = lambda k, n: [f"w{k}x{j}" for j in range(n)]
    pages = []
    for k in range(60):
        blocks = [" ".join(words(500 + k // 2, 14)), " ".join(words(k, 30) + words(700 + k % 30, 9) + words(1000 + k, 25)), " ".join(words(2000 + rng.randrange(20), rng.randint(3, 9))), " ".join(words(3000 + k, 20))]
        rng.shuffle(blocks)
        pages.append(blocks)
    pages.append(list(pages[0]))
    monkeypatch.setattr(hs, "SHARD_BYTES", shard)
    rows = [(k, f"https://h.example/{k}", "<body>" + "".join(f"<div>{b}</div>" for b in p) + "</body>") for k, p in enumerate(pages)]
    got = {r.page_id: r.text for r in hs.extract(spark.createDataFrame(rows, "page_id long, url string, html string").repartition(4)).collect()}
    want = brute(pages)
    assert [got[k] for k in range(len(pages))] == want
    assert not any("w700x" in t or "w500x0" in t for t in want) and "w0x0" in want[0]


@pytest.mark.parametrize(
    ("page", "text"),
    [
        ("<p class=it's>one</p><p>it's two</p>", "one\nit's two"),
        ('<article><div class="share-price-table"><p>a b</p></div><p class="notice-of-intent">c</p><h2 id="search">d</h2></article>', "a b\nc\nd"),
        ('<article><p class="related">' + " ".join("abcdefghi") + '</p><p class="related">short</p><div class="post-comments">gone</div><a title="x>y">z</a></article>', " ".join("abcdefghi") + "\nz"),
        ("<article><p>x</p>" + '<a b="1" c="2" ' * 2000, "x"),
        ("<article><p>" + "long words " * 300_000 + "</p></article>", ("long words " * 300_000).strip()),
        ('<article><p title="never closed>x</p><p>y</p></article>', "x\ny"),
    ],
)
def test_odd_markup(page, text):
    assert hs.unique_text([hs.page_blocks(page)]) == [text]


def test_hints_inside_an_article_go_where_the_host_repeats_them():
    hint = lambda k: f"<p class='article-share'>{' '.join(f's{k}y{j}' for j in range(12))}</p>"
    pages = [hs.page_blocks(f"<article><p>text {k}</p>{hint(k // 2)}{hint(100 + k)}</article>") for k in range(4)]
    for k, text in enumerate(hs.unique_text(pages)):
        assert f"s{k // 2}y0" not in text and f"s{100 + k}y0" in text and text.startswith(f"text {k}")
    counts = hs.block_counts(pages)
    assert counts == {(hs.BODY, False): 4, (hs.HINT, True): 4, (hs.HINT, False): 4}
