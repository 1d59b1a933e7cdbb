"""Extraction, top-k, mixing and the pipeline."""

import importlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from semcloak.llm import cube_mixing as cm
from semcloak.llm import host_suffix as hs
from semcloak.llm import vertical_topk as vt

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize(
    ("page", "text"),
    [
        (None, ""),
        ("", ""),
        ("<html><body><nav>Home</nav><article><h1>A &amp; B</h1><p>one<br>two<p> three\n\t four</article><footer>f</footer>", "A & B\none two\nthree four"),
        ("<article><p>x</p><div class='comments'><p>no</p></div><aside>no</aside><form><p>no</p></form><p>y</p></article>", "x\ny"),
        ("<body><div class='cookie-notice'>no</div><main><p>x<script>var a='</p>'</script></p></main><div id=sidebar>no</div></body>", "x"),
        ("<article><p>1 &lt; 2 <!-- no --> &eacute;&#8364;</p><style>p{}</style></article>", "1 < 2 é€"),
        ("<div class='ad'><p>no</p></div><article><section id=comments><article class=comment>no</article></section><p>yes</p></article>", "yes"),
        ("<body class='has-sidebar'><p>plain text</p></body>", "plain text"),
        ("<article><p>a<p>b</article", "a\nb"),
        ("just text", "just text"),
    ],
)
def test_blocks(page, text):
    assert hs.unique_text([hs.page_blocks(page)]) == [text]


def test_covered_against_brute_force():
    rng = np.random.default_rng(8)
    for _ in range(30):
        tokens = rng.integers(0, 3, 120).astype(np.uint64)
        content = np.repeat(np.arange(6), 20)
        want = np.zeros(120, bool)
        for i in range(120 - 7):
            for j in range(120 - 7):
                if content[i] != content[j] and (tokens[i : i + 8] == tokens[j : j + 8]).all():
                    want[i : i + 8] = True
        got = hs.covered_tokens(tokens, content)
        assert (got == want).all()
    order, rank = hs.suffix_order(tokens)
    keys = [tuple(tokens[i : i + 8].tolist()) for i in order]
    assert all(a[: min(len(a), len(b))] <= b for a, b in zip(keys, keys[1:]))


def test_repeated_runs_of_plain_pages_go(spark):
    menu = "<div>" + "</div><div>".join(f"item number {k} of our menu" for k in range(5)) + "</div>"
    pages = [(k, f"http://h.example/{k}", f"<body>{menu}<div>" + " ".join(f"word{k}x{j}" for j in range(30)) + "</div></body>", "x") for k in range(4)]
    pages += [(10, None, None, "x"), (11, "http://h.example/11", pages[0][2], "x"), (None, "u", "", "x")]
    got = {r.page_id: r for r in hs.extract(spark.createDataFrame(pages, "page_id long, url string, html string, host string")).collect()}
    for k in range(4):
        assert got[k].text == " ".join(f"word{k}x{j}" for j in range(30))
    assert got[11].text == got[0].text  # a copy of a page does not make it boilerplate
    assert got[10].text == "" and got[None].n_chars == 0
    assert hs.extract(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def test_copied_articles_stay(spark):
    art = "<article><p>" + " ".join(f"w{j}" for j in range(40)) + "</p></article>"
    rows = [(k, "http://h/", f"<nav>m{k}</nav>{art}<footer>{k}</footer>") for k in range(5)]
    assert {r.text for r in hs.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()} == {" ".join(f"w{j}" for j in range(40))}


def test_a_large_hosts_shards_are_compared(spark, monkeypatch):
    """Passages on few pages of a large host go as they do on a small one."""
    rng = np.random.default_rng(11)
    own = lambda k, n=40: " ".join(f"w{k}x{j}" for j in range(n))
    rows = []
    for k in range(60):
        shared = "".join(f"<div>{own(1000 + g, 12)}</div>" for g in {k // 2, 30 + k % 20})  # each on two or three pages
        split = f"<p>{own(2000 + k // 2, 3)}</p><p>{own(3000 + k // 2, 4)}</p>"  # a window over a block's end
        rows.append((k, f"http://h/{k}", f"<body><nav>n{k}</nav>{shared}<div>{own(k, int(rng.integers(12, 60)))}</div>{split}</body>"))
    rows += [(100, "http://h/100", rows[0][2]), (101, "http://h/0", rows[3][2]), (102, "http://h/102", f"<article><p>{own(7)}</p></article>"), (103, "http://h/103", None), (104, "http://other/", rows[5][2])]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(3)
    want = {r.page_id: r.text for r in hs.extract(df).collect()}
    monkeypatch.setattr(hs, "SHARD_BYTES", 2000)
    got = {r.page_id: r.text for r in hs.extract(df).collect()}
    assert got == want and len(got) == len(rows)
    assert "w1000x0" not in got[0] and "w0x0" in got[0] and "w7x0" not in got[7]
    assert "w1002x0" in got[104]  # the only page of its host


def brute_topk(rows, k):
    ok = [(i, np.floor(64 * np.array(v, float))) for i, v in rows if i is not None and v is not None and all(x is not None and np.isfinite(x) for x in v)]
    out = {}
    for i, q in ok:
        if i % 20 == 0:
            s = sorted((-int(q @ c), j) for j, c in ok if j != i)[:k]
            out[i] = [(n + 1, j, -x) for n, (x, j) in enumerate(s)]
    return out


def test_topk_with_ties_and_bad_vectors(spark):
    rng = np.random.default_rng(2)
    rows = [(int(i), [float(np.float32(x)) for x in rng.normal(size=40)]) for i in range(90)]
    rows += [(100 + i, rows[3][1]) for i in range(30)] + [(200, None), (201, [None] * 40), (220, [float("nan")] * 40), (240, [float("inf")] + [0.0] * 39), (None, rows[0][1])]
    df = spark.createDataFrame([(*r, 1, 2.0) for r in rows], "vec_id long, embedding array<float>, id int, score double").repartition(5)
    got = defaultdict(list)
    for r in vt.search(df, df.where("vec_id % 20 = 0")).collect():
        got[r.query_id].append((r["rank"], r.vec_id, r.score))
    assert {k: sorted(v) for k, v in got.items()} == brute_topk(rows, 20)
    assert vt.search(df.where("false"), df.where("false")).count() == 0
    few = df.where("vec_id < 5")
    assert vt.search(few, few.where("vec_id = 0")).count() == 4


@pytest.mark.parametrize("parts", [1, 4])
def test_topk_of_mixed_lengths(spark, parts):
    rng = np.random.default_rng(5)
    rows = [(k, [float(x) for x in rng.normal(size=3 if k % 5 == 0 and k % 40 else 24)]) for k in range(120)]
    want = {}
    for width in (3, 24):
        want |= brute_topk([r for r in rows if len(r[1]) == width], 20)
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").repartition(parts)
    got = defaultdict(list)
    for r in vt.search(df, df.where("vec_id % 20 = 0")).collect():
        got[r.query_id].append((r["rank"], r.vec_id, r.score))
    assert {k: sorted(v) for k, v in got.items()} == want and len(want) == 6


def test_topk_beyond_float_range():
    top = vt.TopK(np.array([1]), np.array([[2.0**40, 1.0]]), 2)
    top.add(np.array([5, 6, 7]), np.array([[2.0**40, 3.0], [2.0**40, 4.0], [0.0, 0.0]]))
    assert top.best[0][1].tolist() == [6, 5] or top.best[0][0][0] == 2**63 - 1


def fill(sizes):
    """Targets by sharing out again and again."""
    names = sorted(sizes, key=lambda s: (s is None, s or ""))
    w = {s: k % 3 + 1 for k, s in enumerate(names)}
    total, full, target = sum(sizes.values()), set(), {}
    while True:
        rest, weights = total - sum(3 * sizes[s] for s in full), sum(w[s] for s in names if s not in full)
        target = {s: 3.0 * sizes[s] if s in full else rest * w[s] / weights for s in names}
        over = {s for s in names if s not in full and target[s] > 3 * sizes[s]}
        if not over:
            return target
        full |= over


@pytest.mark.parametrize("seed", range(4))
def test_targets_by_refilling(spark, seed):
    rng = np.random.default_rng(seed)
    sizes = {s: int(x) for s, x in zip(["b", "a", "é", "Z", None, "zz", ""], rng.choice([0, 1, 5, 40, 1000, 100000], 7))}
    df = spark.createDataFrame([(s, x) for s, x in sizes.items()], "source string, size long")
    got = {r.source: r.target for r in cm.source_targets(df).collect()}
    want = fill(sizes)
    assert all(abs(got[s] - want[s]) < 1e-6 * max(1, want[s]) for s in sizes)


def test_targets_of_many_sources(spark):
    rng = np.random.default_rng(8)
    sizes = {f"host{k}": int(10 ** rng.uniform(0, 7)) for k in range(3000)} | {None: 5_000_000, "": 0}
    df = spark.createDataFrame([(s, x // 2) for s, x in sizes.items()] + [(s, x - x // 2) for s, x in sizes.items()], "source string, size long").repartition(6)
    out = cm.source_targets(df)
    got, want = {r.source: r for r in out.collect()}, fill(sizes)
    assert all(abs(got[s].target - want[s]) < 1e-9 * max(1, want[s]) and got[s].source_size == sizes[s] and got[s].n == 2 for s in sizes)
    assert abs(sum(r.target for r in got.values()) / sum(sizes.values()) - 1) < 1e-9


def test_targets_where_nothing_has_words(spark):
    rows = cm.source_targets(spark.createDataFrame([("a", 0), (None, 0), ("b", 0)], "source string, size long")).collect()
    assert sorted((r.source or "", r.target) for r in rows) == [("", 0.0), ("a", 0.0), ("b", 0.0)]
    assert cm.source_targets(spark.createDataFrame([], "source string, size long")).collect() == []


def test_flight_keeps_totals():
    rng = np.random.default_rng(1)
    sizes = rng.integers(1, 500, 400).astype(float)
    p = np.full(400, 0.37)
    out = cm.flight(p, np.vstack([np.ones(400), sizes]), np.random.default_rng(2))
    assert ((out > 0) & (out < 1)).sum() <= 2
    assert abs(out.sum() - p.sum()) < 1e-6 and abs((out * sizes).sum() - (p * sizes).sum()) < 1e-3
    means = np.mean([cm.flight(p[:20], np.vstack([np.ones(20), sizes[:20]]), np.random.default_rng(s)) for s in range(600)], axis=0)
    assert abs(means - 0.37).max() < 0.1  # inclusion probabilities hold


def test_mix(spark, odd_docs, no_docs):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rows = cm.mix_counts(docs).collect()
    assert sorted(r.id for r in rows) == sorted(r.doc_id for r in docs.collect())
    by = defaultdict(lambda: [0, 0.0])
    for r in rows:
        assert 0 <= r.taken <= 3 * r.size
        by[r.source][0] += r.taken
        by[r.source][1] = r.target
    assert all(abs(t - want) <= max(0.02 * want, 60) for t, want in by.values())
    again = cm.mix_counts(docs.repartition(3)).collect()
    assert Counter(map(tuple, again)) == Counter(map(tuple, rows))
    mix = Counter(r.doc_id for r in cm.mixed_documents(docs).collect())
    assert mix == Counter({r.id: r.copies for r in cm.mix_counts(docs, key_cols=tuple(docs.columns)).collect() if r.copies})
    assert cm.mix_counts(odd_docs).count() == odd_docs.count()
    assert cm.mixed_documents(odd_docs).columns == odd_docs.columns and cm.mixed_documents(odd_docs).count() > 0
    assert cm.mix_counts(no_docs).count() == 0 and cm.mixed_documents(no_docs).count() == 0


def test_pipeline_stages(spark, tmp_path):
    cp = importlib.import_module("corpus_pipeline")
    docs = spark.read.parquet(f"{SF}/documents.parquet").unionByName(spark.createDataFrame([(90001, None, "en", "src0", 0), (90002, "1234 !", None, None, 6)], "doc_id long, text string, lang string, source string, n_chars long"))
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    spark.read.parquet(f"{SF}/benchmark.parquet").write.parquet(f"{tmp_path}/benchmark.parquet")
    frame = spark.read.parquet(f"{tmp_path}/documents.parquet")
    seen = [frame]
    for k, (name, stage) in enumerate(cp.STAGES[:-1]):
        out = stage(spark, seen[-1], str(tmp_path))
        assert out.columns == frame.columns, name
        out.write.parquet(f"{tmp_path}/{k}")
        seen.append(spark.read.parquet(f"{tmp_path}/{k}"))
    ids = [{r.doc_id for r in s.collect()} for s in seen]
    assert ids[0] - ids[1] == {90001, 90002}
    from tests.llm.test_dedup import classes
    from tests.llm.test_texts import brute_contamination

    text = {r.doc_id: r.text for r in frame.collect()}
    comp = classes([(i, text[i]) for i in ids[1]], 5, 80)
    assert ids[2] == {i for i in ids[1] if comp[i][1] == i}
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    dirty = {i for i in ids[2] for n, h, _ in [brute_contamination(text[i], items)] if h and 20 * h >= n}
    assert ids[3] == ids[2] - dirty and dirty
    assert ids[4] <= ids[3]
    assert cp.run(spark, str(tmp_path)).count() == seen[4].count()
    for name, stage in cp.STAGES[:-1]:
        assert stage(spark, frame.where("false"), str(tmp_path)).count() == 0, name


def test_registry_names(spark):
    entry = importlib.import_module("__spark_entry__")
    names = [q for q in entry.queries() if q.startswith("op") and q[2].isdigit()]
    assert sorted(int(n[2:].split("_")[0]) for n in names) == list(range(1, 11)) and "pipeline" in entry.queries()
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert F is not None


def test_topk_of_repeated_query_rows(spark):
    rng = np.random.default_rng(7)
    rows = [(int(k), [float(x) for x in rng.integers(-3, 4, 20)]) for k in range(70)]
    other = [float(x) for x in rng.integers(-3, 4, 20)]
    df = spark.createDataFrame([*rows, rows[20], rows[20], (40, other)], "vec_id long, embedding array<double>").repartition(3)
    got = defaultdict(list)
    for r in vt.search(df, df.where("vec_id % 20 = 0"), k=9).collect():
        got[r.query_id].append((r["rank"], r.vec_id, r.score))
    every = [*rows, rows[20], rows[20], (40, other)]

    def best(i, q):
        s = sorted((-int(np.floor(64 * np.array(q)) @ np.floor(64 * np.array(c))), j) for j, c in every if j != i)[:9]
        return [(n + 1, j, -x) for n, (x, j) in enumerate(s)]

    assert {k: sorted(v) for k, v in got.items()} == {k: sorted(best(k, rows[k][1]) + (best(40, other) if k == 40 else [])) for k in (0, 20, 40, 60)}
