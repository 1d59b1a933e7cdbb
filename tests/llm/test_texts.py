"""Winnowing, secrets, languages, quality, licenses, tokens on small and odd inputs."""

import hashlib
import random
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from semcloak.llm import bytescan as bs
from semcloak.llm import license_cosine as lc
from semcloak.llm import rank_language as rl
from semcloak.llm import secret_index as si
from semcloak.llm import token_store as ts
from semcloak.llm import tree_quality as tq
from semcloak.llm import winnowing as wn

ALNUM = re.compile("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+")


def low(t):
    return t.translate({c: c + 32 for c in range(65, 91)})


def brute_contamination(text, items, span=13):
    w = ALNUM.findall(low(text or ""))
    hit, ids = [0] * len(w), set()
    for i, t in items:
        v = ALNUM.findall(low(t or ""))
        m = min(span, len(v))
        wins = {tuple(v[k : k + m]) for k in range(len(v) - m + 1)} if m else set()
        for k in range(len(w) - m + 1 if m else 0):
            if tuple(w[k : k + m]) in wins:
                ids.add(str(i))
                hit[k : k + m] = [1] * m
    return len(w), sum(hit), sorted(ids)


def test_winnowing_against_brute_force(spark):
    rng = random.Random(3)
    words = ["t%d" % k for k in range(40)]
    text = lambda n: " ".join(rng.choice(words) for _ in range(n))
    items = [(k, text(n)) for k, n in enumerate([1, 3, 12, 13, 14, 40, 0, 80])] + [(99, None), (98, "T1, t2; T3")]
    docs = []
    for k in range(60):
        t = text(rng.randint(0, 60)).split()
        w = (items[rng.randrange(len(items))][1] or "").split()
        a = rng.randint(0, max(0, len(w) - 5))
        b = rng.randint(a, len(w))
        at = rng.randint(0, len(t))
        docs.append((k, " ".join(t[:at] + w[a:b] + t[at:])))
    got = wn.contamination(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")).collect()
    assert len(got) == len(docs)
    for r in got:
        assert (r.n_words, r.n_hit, r["items"]) == brute_contamination(docs[r.id][1], items)


def test_winnowing_odd_rows(spark, odd_docs, no_docs):
    items = spark.createDataFrame([(1, "alpha beta gamma", 5), (2, None, 6), (None, "one", 7)], "item_id long, text string, rk long")
    rows = wn.contamination(odd_docs, items).collect()
    assert len(rows) == odd_docs.count()
    assert {r.n_hit for r in rows if r.id == 3} == {3} and {r.n_hit for r in rows if r.id in (1, 2, 6)} == {0}
    assert [r.n_hit for r in rows if r.id == 5] == [60000]
    assert wn.contamination(no_docs, items).count() == 0
    assert {r.n_hit for r in wn.contamination(odd_docs, items.where("false")).collect()} == {0}
    assert wn.sha([]) == hashlib.sha256(b"").hexdigest()


def test_every_shared_span_has_a_common_fingerprint():
    import pyarrow as pa

    from semcloak.llm import bytescan as bs

    rng = random.Random(1)
    span = [f"s{k}" for k in range(13)]
    for _ in range(50):
        texts = [" ".join([f"a{rng.random()}" for _ in range(rng.randint(0, 9))] + span + [f"b{rng.random()}" for _ in range(rng.randint(0, 9))]) for _ in range(2)]
        buf, bounds, _ = bs.text_buffers(pa.array(texts))
        h, r = wn.fingerprints(bs.Words(buf, bounds, 0, 2, bs.SPACE_SEPARATED), 13, [])
        assert set(h[r == 0].tolist()) & set(h[r == 1].tolist())


SECRETS = [
    ('token = "abcdefgh"', 1, 0, 0), ("PassWord:short", 0, 0, 0), ("api_key=12345678 APIKEY : 'x.y-z_=+/12'", 2, 0, 0), ("AKIA" + "A" * 12, 0, 1, 0), ("AKIA" + "A" * 11, 0, 0, 0), ("f" * 32, 0, 0, 1), ("F" * 40, 0, 0, 0),
    ("secret=" + "0" * 31, 1, 0, 0), ("secret=" + "0" * 32, 1, 0, 1), ("é\U0001f600 passwd=é token=aaaaaaaa", 1, 0, 0), ("token=token=abcdefgh", 1, 0, 0),
]


def test_secrets(spark):
    got = si.find_secrets(spark.createDataFrame([(k, s[0]) for k, s in enumerate(SECRETS)], "doc_id long, text string")).orderBy("id").collect()
    assert [(r.n_assign, r.n_access, r.n_hex) for r in got] == [s[1:] for s in SECRETS]
    assert got[9].spans == "assign:12:26"  # code points
    assert got[9].base_sha256 == hashlib.sha256(b"assign:12:26").hexdigest()


def test_secret_index_loses_no_match():
    rng = random.Random(2)
    sc = si.Scanner()
    parts = ["password", "PASSWD", "secret", "Token", "api_key", "apikey", "=", ": ", "'", "abcdefgh1", "AKIA", "ABCDEFGHIJKLMNOP", "0123456789abcdef" * 2, " ", "\n", "ghp_", "x" * 40, "-----BEGIN RSA PRIVATE KEY-----", "é"]
    for _ in range(400):
        text = "".join(rng.choice(parts) for _ in range(rng.randint(0, 9)))
        raw = np.frombuffer(text.encode(), np.uint8)
        found = sc.candidates(raw, np.array([0, len(raw)]))
        for k in range(len(sc.rules)):
            if sc.spans(text, [k]):
                assert found[k].tolist() == [0], (text, sc.rules[k].kind)


def test_rules_beyond_ascii_lose_no_match():
    from dataclasses import replace

    rule = replace(si.RULES[0], pattern="clé=[a-z]+|motdépasse")
    sc = si.Scanner((rule,))
    for text, hit in (("la clé=abc", True), ("motdépasse", True), ("nothing", False)):
        raw = np.frombuffer(text.encode(), np.uint8)
        assert not hit or sc.candidates(raw, np.array([0, len(raw)]))[0].tolist() == [0]
    assert si._indexed(si.trigram_query("abcdé")) == ("and", frozenset({"abc", "bcd"}))


def test_trigram_queries():
    assert si.trigram_query("abcd") == ("and", frozenset({"abc", "bcd"}))
    assert si.trigram_query("[0-9]+") is True
    assert si.trigram_query("(abc|xyz)q?") == ("or", frozenset({"abc", "xyz"})) or si._named(si.trigram_query("(abc|xyz)q?")) >= {"abc", "xyz"}
    assert si.trigram_query("(ab)*c") is True


def test_secrets_odd_rows(odd_docs, no_docs):
    rows = si.find_secrets(odd_docs).collect()
    assert len(rows) == odd_docs.count() and all(r.spans == "" for r in rows)
    assert si.find_secrets(no_docs).count() == 0
    assert si.redact(odd_docs).count() == odd_docs.count()


def test_redaction(spark):
    df = spark.createDataFrame([(1, "a token=abcdefgh b")], "doc_id long, text string")
    assert si.redact(df).first().text == "a <assign> b"


def test_language(spark, odd_docs, no_docs):
    train = spark.createDataFrame([("the cat and the dog are with the man of the house", "en"), ("der hund und die katze sind bei dem mann im haus", "de"), (None, "en"), ("xyz", None)] * 5, "text string, lang string")
    prof = rl.learn_profiles(train)
    assert {p[0] for p in prof} == {"en", "de"}
    rows = {(r.id, r.lang_pred): r.score for r in rl.identify(odd_docs, prof).collect()}
    assert (10, "de") in rows and {(i, "und") for i in (1, 2, 8, 9)} <= set(rows) and all(0 <= s <= 1 for s in rows.values())
    assert (11, "und") not in rows  # letters beyond ASCII
    assert {r.lang_pred for r in rl.identify(odd_docs, []).collect()} == {"und"}
    assert rl.identify(no_docs, prof).count() == 0 and rl.learn_profiles(no_docs) == []


def test_out_of_place_distance():
    prof = rl.Profiles([("a", 1, 0), ("a", 2, 1), ("b", 2, 0)])
    d, most = prof.distances(np.array([1, 1, 2, 3], np.uint32), np.zeros(4, np.int64), 1)
    assert d.tolist() == [[0 + 0 + rl.PROFILE, rl.PROFILE + 1 + rl.PROFILE]] and most.tolist() == [3 * rl.PROFILE]


def test_quality_learns_and_scores(spark, odd_docs, no_docs):
    rng = random.Random(4)
    good = [(k, " ".join(rng.choice("the of and cat dog house".split()) for _ in range(50)) + ".") for k in range(60)]
    bad = [(100 + k, " | ".join(rng.choice("the of and cat dog house".split()) + "###" for _ in range(50))) for k in range(60)]
    docs = spark.createDataFrame(good + bad, "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i < 100)) for i, _ in good + bad] + [(None, 1), (5000, None)], "doc_id long, quality int")
    model = tq.learn(docs, labels.where("doc_id % 3 <> 0"))
    s = {r.id: r.score for r in tq.score(docs, model).collect()}
    assert min(s[i] for i, _ in good) > 0.7 and max(s[i] for i, _ in bad) < 0.3
    rows = tq.score(odd_docs, model).collect()
    assert len(rows) == odd_docs.count() and all(0 <= r.score <= 1 for r in rows)
    assert tq.score(no_docs, model).count() == 0
    assert {r.score for r in tq.score(odd_docs, tq.learn(no_docs, labels.where("false"))).collect()} == {0.5}
    again = tq.learn(docs.repartition(7), labels.where("doc_id % 3 <> 0").repartition(5))
    assert np.array_equal(again.value, model.value)


def test_flat_trees_match_a_walk():
    rng = np.random.default_rng(0)
    x = rng.normal(size=(400, 6))
    y = ((x[:, 0] > 0) ^ (x[:, 3] > 0.5)).astype(float)
    m = tq.fit(x, y, trees=20, depth=3)
    flat = m.scores(x)
    for r in range(0, 400, 37):
        total = m.start
        for node in m.roots:
            while m.left[node] != node:
                node = m.left[node] + (x[r, m.stat[node]] > m.cut[node])
            total += m.value[node]
        assert abs(1 / (1 + np.exp(-total)) - flat[r]) < 1e-12
    assert ((flat > 0.5) == (y == 1)).mean() > 0.9


def test_licenses(spark, odd_docs, no_docs):
    rows = [(1, "Released under the MIT License.", "p/a/LICENSE"), (2, "some code here", "p/a/b/c.py"), (3, "x\nLicensed under the Apache License, Version 2.0.\ny z" + " w" * 30, "p/a/d.py"), (4, "nothing", "q/e.py"), (5, None, "p/a/f"), (6, "the of under to", None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, where_ string")
    got = {r.id: (r.own_license, r.license, r.origin) for r in lc.scan_licenses(docs, F.col("where_")).collect()}
    assert got == {1: ("MIT", "MIT", "own"), 2: (None, "MIT", "inherited"), 3: ("Apache-2.0", "Apache-2.0", "own"), 4: (None, None, "none"), 5: (None, "MIT", "inherited"), 6: (None, None, "none")}
    assert lc.scan_licenses(odd_docs, F.col("path")).count() == odd_docs.count()
    assert lc.scan_licenses(no_docs, F.col("path")).count() == 0


def test_licenses_beyond_single_lines(spark):
    """Wrapped headers, headers with more on their line, and whole license files."""
    full, fill = dict(lc.full_texts()), " ".join(f"w{k}" for k in range(80))
    mit = "// Permission is hereby granted, free of charge, to any person obtaining a\n// copy of this software and associated documentation files, to deal in\n// the Software without restriction."
    rows = [
        (1, f"{mit}\n{fill}", "a/1"), (2, f"# Licensed under the Apache\n# License, Version 2.0.\n{fill}", "a/2"), (3, f"{fill} Released under the MIT License. {fill}", "a/3"),
        (4, full["GPL-2.0"], "b/COPYING"), (5, fill, "b/x/5"), (6, full["BSD-2-Clause"].replace("<year>", "1999"), "c/LICENSE"), (7, None, "c/7"), (8, f"{fill}\nlicense of the software under version", "d/8"), (9, full["MIT"], "e/LICENSE"), (10, full["GPL-3.0"], "f/COPYING"),
    ]
    docs = spark.createDataFrame(rows + [(100 + k, f"v{k} the of and to", None) for k in range(40)], "doc_id long, text string, where_ string")
    got = {r.id: (r.own_license, r.license, r.origin) for r in lc.scan_licenses(docs, F.col("where_")).collect()}
    own = {1: "MIT", 2: "Apache-2.0", 3: "MIT", 4: "GPL-2.0", 6: "BSD-2-Clause", 9: "MIT", 10: "GPL-3.0"}
    assert {k: v[0] for k, v in got.items() if v[0]} == own and len(got) == 50
    assert got[5] == (None, "GPL-2.0", "inherited") and got[7] == (None, "BSD-2-Clause", "inherited")


def test_license_plan_has_no_python(spark, odd_docs):
    plan = lc.scan_licenses(odd_docs, F.col("path"))._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Pandas|MapInArrow|Cartesian", plan)


def test_coder_round_trip():
    rng = np.random.default_rng(3)
    for n in (1, 2, 63, 64, 5000, 300_000):
        ids = np.minimum(rng.zipf(1.3, n), 49_000).astype(np.uint32)
        coder = ts.Coder(ts.scaled_frequencies(np.bincount(ids, minlength=50_000)))
        data = ts.pack_block(coder, [5, None], [n - 1, 1], ids)
        docs, lengths, back = ts.unpack_block(coder, data, zlib.crc32(data))
        assert docs == [5, None] and lengths.tolist() == [n - 1, 1] and np.array_equal(back, ids)
        with pytest.raises(ValueError):
            ts.unpack_block(coder, data[:-1] + b"\x00x", zlib.crc32(data))


def test_tokens_of_odd_rows(spark, odd_docs, no_docs):
    from semcloak import _tokenizer_assets
    from tokenizers import Tokenizer

    path = str(_tokenizer_assets.path("word_bpe_49k.json"))
    tok = Tokenizer.from_file(path)
    got = ts.read_token_files(spark, ts.write_token_files(odd_docs, path)).orderBy("start").collect()
    rows = sorted([(r.doc_id is not None, r.doc_id or 0, r.text is not None, r.text or "") for r in odd_docs.select("doc_id", "text").collect()])
    at = 0
    for r, (known, doc, _, text) in zip(got, rows, strict=True):
        ids = [*tok.encode(text, add_special_tokens=False).ids, 2]
        assert (r.id, r.start, r.n_tokens, r.ids_crc32) == (doc if known else None, at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        at += len(ids)
    assert ts.read_token_files(spark, ts.write_token_files(no_docs, path)).count() == 0


def test_word_encoder_agrees_with_the_tokenizer():
    from semcloak import _tokenizer_assets
    from tokenizers import Tokenizer

    rng = random.Random(9)
    letters = ["a", "B", "é", "É", "İ", "ſ", "'s", "'", "!", " ", "\n", "\t", "1", "²", " ", "_", "<|endoftext|>", "Σ", "中", "\U0001f600", "\x1c", "ﬁ", "<|", " "]
    for name in ("word_bpe_49k.json", "byte_bpe_50k.json"):
        path = str(_tokenizer_assets.path(name))
        enc, tok = ts.WordEncoder(path), Tokenizer.from_file(path)
        for _ in range(1500):
            text = "".join(rng.choice(letters) for _ in range(rng.randint(0, 14)))
            assert np.frombuffer(enc.ids(text), "<u4").tolist() == tok.encode(text, add_special_tokens=False).ids, text


def test_quality_bound_holds_for_repeated_ids(spark, monkeypatch):
    seen = []
    monkeypatch.setattr(tq, "fit", lambda x, y: seen.append(len(y)))
    docs = spark.range(400).select(F.lit(1).alias("doc_id"), F.concat(F.lit("text "), "id").alias("text"))
    tq.learn(docs, spark.createDataFrame([(1, 1)], "doc_id long, quality int"), max_rows=10)
    assert seen == [10]


def plain_statistics(text):
    """The statistics in plain Python."""
    raw = (text or "").encode()
    if not raw:
        return [0.0] * len(tq.NAMES)
    low = bytes(b + 32 if 65 <= b <= 90 else b for b in raw)
    words = re.findall(rb"[^ \t\n\x0b\x0c\r]+", low)
    spans = [m.span() for m in re.finditer(rb"[^ \t\n\x0b\x0c\r]+", low)]
    lines = re.findall(rb"[^\n]+", low)
    n, w = len(raw), len(words)
    share = lambda a, b: a / max(b, 1)
    count = lambda f: sum(f(b) for b in raw)
    alnum = lambda b: 97 <= b <= 122 or 65 <= b <= 90 or 48 <= b <= 57 or b >= 128
    known = b" \t\x0b\x0c\r\n,.!?|"
    pairs = list(zip(words, words[1:], strict=False))
    return [
        np.log1p(n), np.log1p(w), share(sum(map(len, words)), w), count(lambda b: 97 <= b <= 122 or 65 <= b <= 90) / n, count(lambda b: b >= 128) / n, count(lambda b: 48 <= b <= 57) / n,
        count(lambda b: 65 <= b <= 90) / n, count(lambda b: b in b" \t\x0b\x0c\r") / n, raw.count(b"\n") / n, raw.count(b",") / n, count(lambda b: b in b".!?") / n, count(lambda b: not alnum(b) and b not in known) / n, raw.count(b"|") / n,
        share(len(set(words)), w), share(max([words.count(x) for x in set(words)], default=0), w), 1 - share(len(set(pairs)), len(pairs)), share(sum(len(x) <= 2 for x in words), w), share(sum(len(x) >= 12 for x in words), w), np.log1p(share(n, len(lines))),
        1 - share(len(set(lines)), len(lines)), share(sum(not alnum(x[-1]) and x[-1] not in known for x in words), w), share(sum(65 <= raw[a] <= 90 for a, _ in spans), w),
    ]


def test_quality_statistics_and_splits_against_plain_forms(spark):
    import pyarrow as pa

    from semcloak.llm import bytescan as bs

    texts = [r.text for r in spark.read.parquet("/root/testdata/sf0.001/documents.parquet").limit(120).collect()] + [None, "", "A b\n\nA b\nÉ ##", "|", "x x x x"]
    buf, bounds, _ = bs.text_buffers(pa.array(texts))
    assert np.allclose(tq.statistics(buf, bounds, 0, len(texts)), [plain_statistics(t) for t in texts], atol=1e-9)
    # the first split of the first tree is the best one over all statistics and cuts
    rng = np.random.default_rng(5)
    x, y = rng.integers(0, 12, (300, 3)).astype(float), rng.integers(0, 2, 300).astype(float)
    y[x[:, 1] > 6] = 1
    m = tq.fit(x, y, trees=1, depth=1, ridge=1.0)
    g = y.mean() - y
    h = np.full(300, y.mean() * (1 - y.mean()))
    gain = {}
    for k in range(3):
        for c in np.unique(x[:, k])[:-1]:
            a = x[:, k] <= c
            if h[a].sum() >= 1 and h[~a].sum() >= 1:
                gain[k, c] = sum(g[s].sum() ** 2 / (h[s].sum() + 1) for s in (a, ~a))
    assert (int(m.stat[0]), float(m.cut[0])) == max(gain, key=gain.get)


def test_registered_quality_query(spark):
    sf = "/root/testdata/sf0.01"
    rows = tq.op4_tree_quality(spark, sf).collect()
    labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    assert len(rows) == spark.read.parquet(f"{sf}/documents.parquet").count()
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) and r.predicted == int(r.score >= 0.3) for r in rows)
    good, bad = [[r.score for r in rows if r.held_out and labels.get(r.doc_id) == q] for q in (1, 0)]
    assert np.mean([a > b for a in good for b in bad]) > 0.95


def test_registered_language_query(spark):
    sf = "/root/testdata/sf0.001"
    docs = {r.doc_id: r for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    rows = rl.op8_rank_language(spark, sf).collect()
    assert len(rows) == len(docs) and all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2) and 0 <= r.score <= 1 for r in rows)
    held = [r for r in rows if r.held_out and docs[r.doc_id].lang]
    assert np.mean([r.lang_pred == docs[r.doc_id].lang for r in held]) > 0.95


ASSIGN = re.compile("(password|passwd|secret|token|api_?key)[\"']? *[:=] *[\"']?([A-Za-z0-9+/_.=-]+)", re.I | re.A)


def test_registered_secret_query_against_plain_patterns(spark):
    sf = "/root/testdata/sf0.01"
    got = {r.doc_id: r for r in si.op3_secret_index(spark, sf).collect()}
    for d in spark.read.parquet(f"{sf}/documents.parquet").collect():
        t = d.text or ""
        spans = [(m.start(), 0, "assign", m.end()) for m in ASSIGN.finditer(t) if len(m[2]) >= 8]
        spans += [(m.start(), 1, "access", m.end()) for m in re.finditer("AKIA[A-Z0-9]+", t) if m.end() - m.start() >= 16]
        spans += [(m.start(), 2, "hex", m.end()) for m in re.finditer("[0-9a-f]+", t) if m.end() - m.start() >= 32]
        digest = hashlib.sha256(",".join(f"{k}:{a}:{b}" for a, _, k, b in sorted(spans)).encode()).hexdigest()
        n = [sum(x[1] == k for x in spans) for k in range(3)]
        r = got[d.doc_id]
        assert ([r.n_assign, r.n_access, r.n_hex], r.base_sha256) == (n, digest)
        assert {f"{k}:{a}:{b}" for a, _, k, b in spans} <= set(r.spans.split(","))


def test_winnowing_with_one_passage_in_all_items_and_texts(spark):
    rng = random.Random(8)
    hot = " ".join(f"h{k}" for k in range(20))
    words = lambda n: " ".join(rng.choice(["u1", "u2", "u3", "x"]) for _ in range(n))
    items = [(k, f"{hot} own{k} {words(5)}" if k % 2 else f"own{k} {words(15)} {hot}") for k in range(300)] + [(1000 + k, hot) for k in range(50)]
    docs = [(k, f"{words(k % 40)} {hot} {words(30)}") for k in range(1500)] + [(5, "same words " * 6)] * 700 + [(7000, " ".join(["x"] * 20000)), (7001, "own1 " * 3)]
    items.append((2000, " ".join(["x"] * 200)))
    df = spark.createDataFrame(docs, "doc_id long, text string").repartition(6)
    got = wn.contamination(df, spark.createDataFrame(items, "item_id long, text string")).collect()
    assert len(got) == len(docs)
    some = {r.id: r for r in got if r.id in (3, 77, 1499, 7000, 7001) or r.id == 5 and r.n_words == 12}
    for i in (3, 77, 1499, 7001):
        n, hit, ids = brute_contamination(docs[i][1] if i < 7000 else docs[-1][1], items)
        assert (some[i].n_words, some[i].n_hit, some[i]["items"]) == (n, hit, ids), i
    assert some[7000].n_hit == 20000 and some[7000]["items"] == ["2000"]
    assert some[5].n_hit == 0 and len(some[3]["items"]) >= 350


def test_licenses_of_several_levels_and_several_files(spark):
    mit, apache, gpl = "Released under the MIT License.", "Licensed under the Apache License, Version 2.0.", "Licensed under the GNU General Public License, version 2."
    rows = [
        (1, mit, "a/LICENSE"), (2, "code", "a/b/c/d/x"), (3, apache, "a/b/c/LICENSE"), (4, "code", "a/b/c/y"), (5, "code", "a/b/z"), (6, "code", "ab/x"), (7, "code", "a"),
        (8, gpl, "m/L1"), (9, mit, "m/L2"), (10, mit, "m/L3"), (11, "code", "m/n/x"), (12, gpl, "t/L1"), (13, apache, "t/L2"), (14, None, "t/x"), (15, "code", "t//u"), (16, "", "/root"),
    ]
    docs = spark.createDataFrame(rows + [(100 + k, f"v{k} words that are plain", None) for k in range(30)], "doc_id long, text string, where_ string").repartition(4)
    got = {r.id: (r.license, r.origin) for r in lc.scan_licenses(docs, F.col("where_")).collect()}
    assert [got[k][0] for k in (2, 4, 5, 6, 7)] == ["Apache-2.0", "Apache-2.0", "MIT", None, None]  # the nearest ancestor's, not a name's prefix
    assert got[11] == ("MIT", "inherited") and got[8] == ("GPL-2.0", "own")  # the most frequent of a directory
    assert got[14] == got[15] == ("Apache-2.0", "inherited") and got[16] == (None, "none")  # ties by name


def plain_grams(text: str) -> Counter:
    raw = bytearray()
    data = text.encode()
    for k, c in enumerate(data):
        upper = c >= 0x80 and k and data[k - 1] == 0xC3 and c <= 0x9E and c != 0x97
        raw += bytes([c + 0x20 if upper or 65 <= c <= 90 else c if 97 <= c <= 122 or c >= 128 else 32])
    raw = b" " + bytes(raw) + b" "
    grams = Counter()
    for k in range(len(raw)):
        for m in (1, 2, 3):
            g = raw[k : k + m]
            # blanks stand only at an n-gram's ends, and never alone
            if len(g) == m and g.strip(b" ") and b" " not in g[1:-1]:
                grams[int.from_bytes(g, "big")] += 1
    return grams


def random_text(rng: random.Random, n: int) -> str:
    return "".join(rng.choice("abcdeABÉé×ß日  \n.,1") for _ in range(n))


@pytest.mark.parametrize("chunk", [1, 2, 3, 7, 64, 500_000])
def test_ngrams_of_long_texts_counted_in_pieces(monkeypatch, chunk):
    monkeypatch.setattr(rl, "CHUNK", chunk)
    rng = random.Random(chunk)
    for _ in range(40):
        texts = [random_text(rng, rng.randint(0, 60)) for _ in range(4)]
        buf, bounds, _ = bs.text_buffers(pa.array(texts))
        found = Counter()
        for i, j in bs.row_chunks(bounds, chunk):
            key, n = rl.gram_counts(buf, bounds, i, j, np.arange(i, j))
            found.update(dict(zip(key.tolist(), n.tolist(), strict=True)))
        assert found == {(r << 24) | g: n for r, t in enumerate(texts) for g, n in plain_grams(t).items()}


def test_language_against_a_plain_form(spark):
    rng = random.Random(5)
    train = [("".join(rng.choice(a) for _ in range(rng.randint(1, 400))), lang) for lang, a in (("p", "abcd é"), ("q", "abxyz É"), ("r", "日本a ")) for _ in range(12)]
    docs = [(k, random_text(rng, rng.randint(0, 300))) for k in range(60)]
    ranked = {}
    for lang in "pqr":
        total = sum((plain_grams(t) for t, x in train if x == lang), Counter())
        ranked[lang] = {g: k for k, (g, _) in enumerate(sorted(total.items(), key=lambda e: (-e[1], e[0]))[: rl.PROFILE])}
    prof = rl.learn_profiles(spark.createDataFrame(train, "text string, lang string").repartition(5))
    assert sorted(prof) == sorted((lang, g, k) for lang, ranks in ranked.items() for g, k in ranks.items())
    got = {r.id: (r.lang_pred, r.score) for r in rl.identify(spark.createDataFrame(docs, "doc_id long, text string"), prof).collect()}
    for k, text in docs:
        mine = [g for g, _ in sorted(plain_grams(text).items(), key=lambda e: (-e[1], e[0]))[: rl.TEXT_PROFILE]]
        away = {x: sum(abs(ranks[g] - i) if g in ranks else rl.PROFILE for i, g in enumerate(mine)) for x, ranks in ranked.items()}
        best = min("pqr", key=lambda x: (away[x], x))
        want = (best, 1 - away[best] / (rl.PROFILE * len(mine))) if any(c.isalpha() for c in text) else ("und", 0.0)
        assert got[k][0] == want[0] and abs(got[k][1] - max(0, want[1])) < 1e-12, text


def test_tokens_of_a_hot_id(spark):
    from semcloak import _tokenizer_assets

    path = str(_tokenizer_assets.path("word_bpe_49k.json"))
    long = "the same beginning of all texts " * 3
    texts = [f"{k} {long}" for k in range(300)] + [f"{long}{k}" for k in range(300)] + ["one text"] * 400
    docs = spark.createDataFrame([(7, t) for t in texts] + [(k, "another text") for k in range(7)], "doc_id long, text string")
    seen = []
    for n in (3, 5):
        files = ts.write_token_files(docs.repartition(n), path)
        assert spark.read.parquet(files).select("part").distinct().count() > 4  # of 8
        rows = ts.read_token_files(spark, files).orderBy("start").collect()
        assert len(rows) == 1007 and [r.id for r in rows] == sorted(r.id for r in rows)
        assert all(a.start + a.n_tokens == b.start for a, b in zip(rows, rows[1:], strict=False))
        seen.append([tuple(r) for r in rows])
    assert seen[0] == seen[1]
