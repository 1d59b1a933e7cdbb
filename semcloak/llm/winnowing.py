"""Benchmark decontamination by winnowed fingerprints.

Words are runs of digits, letters and everything beyond ASCII after lower-casing A-Z. A *window* is
``span`` consecutive words of a benchmark item; an item with fewer words, but some, is one window.

Fingerprints: hashes of K consecutive words, of which every run of W keeps the least, K + W - 1 = span, so each window of
``span`` words names one fingerprint, the same wherever the window stands. Windows shorter than span are their own
fingerprint. Items give each distinct window once, with its fingerprint, a hash of all its words and the class of the item
ids that hold it. A text gives those of its windows whose fingerprint may be an item's (a Bloom filter of bounded size spares
the others the shuffle). Texts and items meet by fingerprint; a hit is extended to the window by the hash of all its
words, 128 bits in all with the fingerprint. The positions of a text's windows give the words hit.

No text leaves the pass that reads it, and a passage that many items and many texts share is one row of windows and one
class of items, however many they are: ids are put together once for each distinct set of classes.

Cases: null and empty texts have no words and are clean; an item without words has no window; an item with a null id
takes no part; repeated rows are judged alike and all stay; null ids of texts are kept; extra columns are ignored; no items: nothing is hit.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from semcloak.llm import bytescan as bs
from semcloak.llm.common import row_key, table
from semcloak.llm.idfilter import IdFilter
from semcloak.runtime import drop, materialise

K = 7
_U = np.uint64
_B1, _B2 = _U(0xD6E8FEB86659FD93), _U(0x9FB21C651E98DF25)


def _rolling(h: np.ndarray, m: int, base: np.uint64) -> np.ndarray:
    """Hash of every run of m words, across rows too."""
    n = len(h) - m + 1
    out = np.zeros(max(n, 0), _U)
    for t in range(m if n > 0 else 0):
        out = out * base + h[t : n + t]
    return bs.mix(out + _U(m))


def windows(words: bs.Words, m: int, span: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(row, position, fingerprint, hash of all words) of every run of m words within a row, m = span or less."""
    h, row = words.hash, words.row_of_word()
    n = len(h) - m + 1
    if n <= 0:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, _U), np.zeros(0, _U)
    at = np.flatnonzero(row[:n] == row[m - 1 :])
    whole = _rolling(h, m, _B2)[at]
    if m < span or m < K:
        return row[at], at - words.first[row[at]], bs.mix(_rolling(h, m, _B1) ^ _U(m))[at], whole
    grams = _rolling(h, K, _B1)
    least = grams[:n].copy()
    for t in range(1, m - K + 1):
        np.minimum(least, grams[t : n + t], out=least)
    return row[at], at - words.first[row[at]], least[at], whole


def fingerprints(words: bs.Words, span: int, short_lengths: list[int]) -> tuple[np.ndarray, np.ndarray]:
    """(fingerprint, row): each row's distinct ones, of the windows of span words and of the short lengths."""
    got = [windows(words, m, span) for m in (span, *short_lengths)]
    row, prints = np.concatenate([g[0] for g in got]), np.concatenate([g[2] for g in got])
    order = np.lexsort((prints, row))
    row, prints = row[order], prints[order]
    new = np.append(True, (prints[1:] != prints[:-1]) | (row[1:] != row[:-1])) if len(row) else np.zeros(0, bool)
    return prints[new], row[new]


_ITEM_WINDOWS = pa.schema([("item_id", pa.string()), ("m", pa.int32()), ("print", pa.int64()), ("words", pa.int64())])


def _item_windows(span: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            buf, bounds, _ = bs.text_buffers(batch.column("text"))
            for i, j in bs.row_chunks(bounds):
                words = bs.Words(buf, bounds, i, j, bs.ALNUM_WORDS)
                counts = np.minimum(words.counts(), span)
                for m in np.unique(counts[counts > 0]).tolist():
                    row, _, prints, whole = windows(words, m, span)
                    mine = counts[row] == m
                    row, prints, whole = row[mine], prints[mine], whole[mine]
                    yield bs.to_batches(_ITEM_WINDOWS, {"item_id": batch.column("item_id").take(pa.array(row + i)), "m": np.full(len(row), m), "print": prints.view(np.int64), "words": whole.view(np.int64)})

    return run


_FOUND = "n_words long, at array<struct<pos:int,m:int,print:long,words:long>>"


def _text_windows(span: int, lengths: list[int], known: IdFilter):
    place = pa.struct([("pos", pa.int32()), ("m", pa.int32()), ("print", pa.int64()), ("words", pa.int64())])
    schema = pa.schema([("n_words", pa.int64()), ("at", pa.list_(place))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            buf, bounds, _ = bs.text_buffers(batch.column("text"))
            for i, j in bs.row_chunks(bounds):
                words = bs.Words(buf, bounds, i, j, bs.ALNUM_WORDS)
                parts = []
                for m in lengths:
                    row, pos, prints, whole = windows(words, m, span)
                    keep = known.maybe(pa.array(prints.view(np.int64)))
                    parts.append((row[keep], pos[keep], np.full(keep.sum(), m), prints[keep], whole[keep]))
                row, pos, m, prints, whole = (np.concatenate(x) for x in zip(*parts, strict=True)) if parts else (np.zeros(0, np.int64),) * 5
                order = np.argsort(row, kind="stable")
                places = pa.StructArray.from_arrays([pa.array(x[order].astype(t) if t else x[order].view(np.int64)) for x, t in ((pos, np.int32), (m, np.int32), (prints, None), (whole, None))], fields=list(place))
                off = np.concatenate([[0], np.cumsum(np.bincount(row, minlength=j - i))]).astype(np.int32)
                lists = pa.ListArray.from_arrays(pa.array(off), places)
                own = [batch.column(k).slice(i, j - i) for k in range(batch.num_columns - 1)]  # all but the text
                yield pa.RecordBatch.from_arrays([*own, pa.array(words.counts(), pa.int64()), lists], names=[*batch.schema.names[:-1], *schema.names])
        bs.give_back()

    return run


def _found(docs: DataFrame, items: DataFrame, id_col: str, text_col: str, item_id_col: str, item_text_col: str, span: int) -> tuple[DataFrame, DataFrame]:
    """(id, rk, n_words, n_hit, items_key) of every row, and (items_key, items) of the distinct sets of items."""
    bench = items.select(F.col(item_id_col).cast("string").alias("item_id"), F.col(item_text_col).cast("string").alias("text")).where("item_id IS NOT NULL AND text IS NOT NULL")
    named = bench.mapInArrow(_item_windows(span), "item_id string, m int, print long, words long").groupBy("print", "words", "m").agg(F.array_sort(F.collect_set("item_id")).alias("ids"))
    named = materialise(named.withColumn("class", F.struct(F.xxhash64("ids").alias("a"), F.xxhash64(F.size("ids"), F.reverse("ids")).alias("b"))), "item_windows")
    lengths = sorted(r.m for r in named.select("m").distinct().collect())  # at most span of them
    base = docs.select(F.col(id_col).alias("id"), row_key(id_col, text_col).alias("rk"), F.col(text_col).cast("string").alias("text"))
    id_type = base.schema["id"].dataType.simpleString()
    seen = materialise(base.mapInArrow(_text_windows(span, lengths, IdFilter.of(named, "print")), f"id {id_type}, rk struct<a:long,b:long>, {_FOUND}"), "text_windows")
    some = F.size("at") > 0
    # equal rows are one text; its places meet the items' windows by fingerprint and by all words
    texts = seen.where(some).groupBy("rk").agg(F.first("at").alias("at"))
    places = texts.select("rk", F.explode("at").alias("p")).select("rk", F.col("p.pos").alias("pos"), F.col("p.m").alias("m"), F.col("p.print").alias("print"), F.col("p.words").alias("words"))
    met = places.join(named.select("print", "words", "m", "class"), ["print", "words", "m"])
    state = F.struct(F.lit(0).cast("long").alias("hit"), F.lit(0).alias("end"))
    grown = lambda s, x: F.struct((s["hit"] + F.greatest(F.lit(0), x["pos"] + x["m"] - F.greatest(s["end"], x["pos"]))).alias("hit"), F.greatest(s["end"], x["pos"] + x["m"]).alias("end"))
    spans, classes = F.array_sort(F.collect_set(F.struct("pos", "m"))), F.array_sort(F.collect_set("class"))
    hits = met.groupBy("rk").agg(spans.alias("spans"), classes.alias("classes")).select("rk", F.aggregate("spans", state, grown)["hit"].alias("n_hit"), "classes")
    hits = materialise(hits.withColumn("items_key", F.struct(F.xxhash64("classes").alias("a"), F.xxhash64(F.size("classes"), F.reverse("classes")).alias("b"))), "hits")
    sets = hits.groupBy("items_key").agg(F.first("classes").alias("classes")).select("items_key", F.explode("classes").alias("class"))
    of_class = named.groupBy("class").agg(F.first("ids").alias("ids"))
    sets = materialise(sets.join(of_class, "class").groupBy("items_key").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("ids")))).alias("items")), "item_sets")
    drop(named)
    clean = seen.where(~some).select("id", "rk", "n_words", F.lit(0).cast("long").alias("n_hit"), F.lit(None).cast("struct<a:long,b:long>").alias("items_key"))
    rest = seen.where(some).select("id", "rk", "n_words").join(hits.drop("classes"), "rk", "left").select("id", "rk", "n_words", F.coalesce("n_hit", F.lit(0).cast("long")).alias("n_hit"), "items_key")
    return clean.unionByName(rest), sets


def contamination(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_id_col: str = "item_id", item_text_col: str = "text", span: int = 13) -> DataFrame:
    """(id, rk, n_words, n_hit, items) for each row of ``docs``; items: ids (as strings, sorted) with occurring windows."""
    rows, sets = _found(docs, items, id_col, text_col, item_id_col, item_text_col, span)
    return rows.join(sets, "items_key", "left").select("id", "rk", "n_words", "n_hit", F.coalesce("items", F.array().cast("array<string>")).alias("items"))


def contaminated_rows(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(rk) of the distinct rows (by ``row_key`` of id and text) that the contamination rule names."""
    rows, _ = _found(docs, items, id_col, text_col, "item_id", "text", 13)
    return rows.where(contaminated(F.col("n_hit"), F.col("n_words"))).select("rk").distinct()


def contaminated(n_hit, n_words):
    """A text is contaminated where its hit words are at least a twentieth of its words."""
    return (n_hit > 0) & (20 * n_hit >= n_words)


def op5_winnowing(spark, sf_dir: str) -> DataFrame:
    rows, sets = _found(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"), "doc_id", "text", "item_id", "text", 13)
    # digests once for each distinct set of items
    digests = sets.select("items_key", F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join("items", ","), 256).alias("items_sha256"))
    hit = rows.where("items_key IS NOT NULL").join(digests, "items_key").drop("items_key")
    clean = rows.where("items_key IS NULL").drop("items_key").withColumns({"n_items": F.lit(0).cast("long"), "items_sha256": F.sha2(F.lit("").cast("binary"), 256)})
    return hit.unionByName(clean).select(F.col("id").alias("doc_id"), "n_words", "n_hit", "n_items", "items_sha256", contaminated(F.col("n_hit"), F.col("n_words")).alias("contaminated"))


def sha(items: list[str]) -> str:
    return hashlib.sha256(",".join(items).encode()).hexdigest()
