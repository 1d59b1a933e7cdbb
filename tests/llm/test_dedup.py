import random
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from semcloak.llm import bytescan as bs
from semcloak.llm import fast_dedup as fd

WORD = re.compile("[^\x20\x09-\x0d]+")


def shingles(text, k):
    w = WORD.findall((text or "").translate({c: c + 32 for c in range(65, 91)}))
    if not w:
        return set()
    return {tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else {tuple(w)}


def classes(rows, k, percent):
    sets = {i: shingles(t, k) for i, t in rows}
    up = {i: i for i in sets}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            if a < b and sets[a] and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b]):
                x, y = root(a), root(b)
                up[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), root(i)) for i in ids}


def test_against_brute_force(spark):
    rng = random.Random(5)
    vocabulary = ["w%d" % k for k in range(300)]
    rows = []
    for g in range(25):
        base = [rng.choice(vocabulary) for _ in range(rng.randint(1, 120))]
        for _ in range(rng.randint(1, 8)):
            copy = [rng.choice(vocabulary) if rng.random() < rng.choice([0, 0.02, 0.06]) else w for w in base]
            rows.append((len(rows), " ".join(copy)))
    for k in (2, 5):
        got = {r.id: (r.n_shingles, r.component_id) for r in fd.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), k=k).collect()}
        assert got == classes(rows, k, 80)


def test_links_that_the_first_pass_leaves_to_the_blocks(spark):
    # the bucket's smallest member is linked with neither of the two others, which are linked with each other
    base = [f"x{k}" for k in range(200)]
    a = base[:110] + [f"a{k}" for k in range(30)]
    b, c = base[15:], base[15:190] + ["c1", "c2"]
    rows = [(1, " ".join(a)), (2, " ".join(b)), (3, " ".join(c))]
    got = {r.id: r.component_id for r in fd.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), k=2).collect()}
    assert got == {i: r for i, (_, r) in classes(rows, 2, 80).items()}
    members = pa.table({"v": [2, 3, 9], "comp": [2, 3, 9], "n": [3, 3, 3], "side": [3, 3, 3], "sk": [np.zeros(fd.KEPT, np.uint16).tobytes()] * 3, "grams": [[1, 2, 3], [1, 2, 3], [7, 8, 9]]})
    found = fd._block_pairs(80)(members).to_pydict()
    assert found == {"a": [2], "b": [3]}


def test_sketch_fills_and_estimates():
    rng = np.random.default_rng(1)
    a = rng.integers(0, 2**63, 900, dtype=np.int64).astype(np.uint64)
    b = np.concatenate([a[:800], rng.integers(0, 2**63, 100, dtype=np.int64).astype(np.uint64)])
    for n in (1, 2, 5, 900):
        s = fd.sketches(a[:n], np.array([n]))
        assert (s != np.iinfo(np.uint64).max).all()
    s = fd.sketches(np.concatenate([a, b]), np.array([900, 900]))
    assert abs((s[0] == s[1]).mean() - 0.8) < 0.1


def test_components_with_long_chains_and_stars(spark):
    edges = [(k, k + 1) for k in range(40)] + [(100, 100 + k) for k in range(1, 60)] + [(200, 199)]
    ids = sorted({x for e in edges for x in e} | {500})
    got = {r.v: r.comp for r in fd.components(spark.createDataFrame([(i,) for i in ids], "v long"), spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {i: 0 if i <= 40 else 100 if 100 <= i < 199 else 199 if i in (199, 200) else i for i in ids}


def test_odd_rows(odd_docs, no_docs):
    rows = fd.near_duplicates(odd_docs, k=2).collect()
    assert len(rows) == odd_docs.count()
    got = {r.id: r for r in rows if r.id is not None}
    assert (got[1].n_shingles, got[1].component_id, got[1].kept) == (0, 1, True)
    assert got[4].component_id == got[3].component_id == 3 and not got[4].kept
    assert got[6].component_id == got[7].component_id == 6  # one word: the sequence is the shingle
    assert [r.component_id for r in rows if r.id is None and r.n_shingles] == [3]
    assert fd.near_duplicates(no_docs).count() == 0


def test_words_match_the_pattern():
    texts = ["", " a  B\tc\x0bd\r\n", "éÉ x", "\x00 \x1f", None, "Z" * 5]
    buf, bounds, _ = bs.text_buffers(pa.array(texts))
    w = bs.Words(buf, bounds, 0, len(texts), bs.SPACE_SEPARATED)
    mine = [w.bytes[s:e].tobytes().decode() for s, e in zip(w.starts, w.ends)]
    assert mine == [x for t in texts for x in WORD.findall((t or "").translate({c: c + 32 for c in range(65, 91)}))]
    sliced = pa.array(texts).slice(1, 3)
    buf, bounds, _ = bs.text_buffers(sliced)
    assert bs.Words(buf, bounds, 0, 3, bs.SPACE_SEPARATED).counts().tolist() == [4, 2, 2]


def test_kept_is_the_smallest(spark):
    out = fd.near_duplicates(spark.createDataFrame([(9, "a b c d e f g"), (4, "a b c d e f g")], "doc_id long, text string"))
    assert {r.id for r in out.where(F.col("kept")).collect()} == {4}


def test_id_filter_never_loses_an_id(spark):
    from semcloak.llm.idfilter import IdFilter

    ids = spark.range(0, 3000, 3).select(F.when(F.col("id") > 0, F.col("id") * 7919 - 5000).alias("k")).repartition(4)
    screen = IdFilter.of(ids, "k")
    df = spark.range(-6000, 24000).select(F.col("id").alias("k"), F.lit("x").alias("text")).unionByName(spark.createDataFrame([(None, "n")], "k long, text string"))
    maybe, clear = screen.rows(df, "k", True), screen.rows(df, "k", False)
    assert df.count() == maybe.count() + clear.count() and clear.join(ids, "k").count() == 0
    assert maybe.where("k IS NULL").count() == 1 and maybe.count() < 0.2 * df.count()
    nothing = IdFilter.of(ids.where("false"), "k")
    assert nothing.rows(df, "k", True).count() == 1


def test_keep_one(odd_docs, no_docs):
    kept = fd.keep_one(odd_docs, k=2)
    assert kept.columns == odd_docs.columns
    ids = sorted(r.doc_id for r in kept.collect() if r.doc_id is not None)
    assert ids == [1, 2, 3, 6, 8, 9, 10, 11]  # 4 and 5 are near copies of 3, 7 of 6
    assert kept.where("doc_id IS NULL").count() == 2
    assert fd.keep_one(no_docs).count() == 0


def test_rows_that_share_an_id(spark):
    rng = random.Random(4)
    text = lambda seed: " ".join(f"w{seed}x{k}" for k in range(30))
    rows = [(1, text(1), "b"), (1, text(2), "a"), (1, text(2), "z"), (2, text(2) + " more", "c"), (3, text(3), "d"), (3, text(1), "e"), (4, text(4), "f"), (4, None, "g"), (4, "", "h"), (5, text(5), "i")]
    rows += [(9, text(100 + k), "j") for k in range(20)] + [(9, text(5), "k")]
    want = {(1, text(1)), (1, text(2)), (3, text(3)), (4, text(4)), (4, None), (4, ""), (5, text(5))} | {(9, text(100 + k)) for k in range(20)}
    tags = set()
    for order in (rows, rng.sample(rows, len(rows))):
        df = spark.createDataFrame(order, "doc_id long, text string, tag string").repartition(5)
        got = fd.keep_one(df).collect()
        assert {(r.doc_id, r.text) for r in got} == want and len(got) == len(want)
        tags |= {r.tag for r in got if r.text == text(2)}
    assert len(tags) == 1  # of equal texts with one id the same row survives in every order
    judged = fd.near_duplicates(df).collect()
    assert {(r.component_id, r.kept) for r in judged if r.id == 1} == {(1, True)} and {r.component_id for r in judged if r.id == 2} == {1}


def test_a_hot_bucket_moves_few_sets(spark, monkeypatch):
    """Thousands of texts in one bucket and two components: only members near one of the other component have their sets dealt."""
    monkeypatch.setattr(fd, "MEMBERS", 64)
    monkeypatch.setattr(fd, "BLOCK", 2000)
    v = spark.range(600).withColumnRenamed("id", "v")
    group = F.when(F.col("v") < 4, F.col("v")).otherwise(F.lit(4) + F.pmod("v", F.lit(2)))
    shared = v.select(F.lit(7).cast("long").alias("key"), "v", F.lit(20).cast("long").alias("n"))
    comp = v.select("v", group.alias("comp"))
    # components 0 and 1 have near sets, all others far ones
    near = F.when(F.col("v") < 2, F.lit(0)).otherwise(group + 1)
    grams = F.transform(F.sequence(F.lit(1), F.lit(20)), lambda k: (near * 1000 + k).cast("long"))
    classes = v.select("v", F.unhex(F.repeat(F.lpad(F.hex(near * 257 + 1), 4, "0"), fd.KEPT)).alias("sk"))
    more = fd._across(shared, comp, classes, v.select("v", grams.alias("grams")), 80)
    assert [tuple(r) for r in more.collect()] == [(0, 1)]
