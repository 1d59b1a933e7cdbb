"""Language identification by rank-order n-gram profiles and the out-of-place distance.

N-grams of 1 to 3 bytes of the letters-only text (A-Z and Latin-1 capitals lower-cased, everything that is no
letter turned into one blank, blanks only at an n-gram's ends). A language's profile is its PROFILE most frequent
n-grams over all training rows, in order; a text's profile its TEXT_PROFILE most frequent ones. The distance is the
sum of rank differences, with the greatest possible difference for an n-gram the language lacks.

Learning reads text and language of the rows that ``is_training`` names; prediction reads text alone. Texts are counted whole, a long
one in pieces, so that a task's memory is bounded beside the text itself and its distinct n-grams.

Cases: null texts and texts without a letter are ``und`` with score 0; ties go to the language that sorts first;
rows with a null language teach nothing; with no training row at all everything is ``und``; repeated rows count as
often as they occur; null ids stay; extra columns are ignored.
"""

from __future__ import annotations

import codecs
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from semcloak.llm import bytescan as bs
from semcloak.llm.common import table

PROFILE = 400
TEXT_PROFILE = 300
#: Bytes of text that are worked on at a time: the n-grams of a chunk take some 150 times its bytes.
CHUNK = 500_000
#: Distinct n-grams that a learning task holds before it passes their counts on.
HELD = 1 << 20
#: Groups of n-grams of a language whose most frequent ones are found apart first.
GROUPS = 8
_U = np.uint64

_LETTER = np.full(256, 32, np.uint8)
_LETTER[97:123] = np.arange(97, 123)
_LETTER[65:91] = np.arange(97, 123)
_LETTER[128:] = np.arange(128, 256)


def letters(raw: np.ndarray) -> np.ndarray:
    """Lower-cased letters' bytes, blanks elsewhere."""
    b = _LETTER[raw]
    lead = np.flatnonzero(b[:-1] == 0xC3) + 1 if len(b) > 1 else np.zeros(0, np.int64)
    upper = lead[(b[lead] >= 0x80) & (b[lead] <= 0x9E) & (b[lead] != 0x97)]
    b[upper] += 0x20
    return b


def ngrams(b: np.ndarray, row: np.ndarray, starts: int | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(code, row) of all n-grams, or of those that begin in the first ``starts`` bytes; ``row``: the row of each byte.

    A row begins and ends with a blank."""
    blank = b == 32
    x = b.astype(np.uint32)
    keep = ~blank[:starts]
    codes, rows = [x[:starts][keep]], [row[:starts][keep]]
    if len(b) > 1:
        same = row[:-1] == row[1:]
        keep = (same & ~(blank[:-1] & blank[1:]))[:starts]
        codes.append(((x[:-1] << 8) | x[1:])[:starts][keep])
        rows.append(row[:-1][:starts][keep])
    if len(b) > 2:
        keep = (same[:-1] & same[1:] & ~blank[1:-1])[:starts]
        codes.append(((x[:-2] << 16) | (x[1:-1] << 8) | x[2:])[:starts][keep])
        rows.append(row[:-2][:starts][keep])
    return np.concatenate(codes), np.concatenate(rows)


def _padded(buf: np.ndarray, bounds: np.ndarray, i: int, j: int) -> tuple[np.ndarray, np.ndarray]:
    """Letters of rows i to j, each row between two blanks, and the row of each byte."""
    sizes = np.diff(bounds[i : j + 1])
    out = np.full(int(sizes.sum()) + 2 * (j - i), 32, np.uint8)
    row = np.repeat(np.arange(j - i), sizes + 2)
    lo = int(bounds[i])
    at = np.arange(int(sizes.sum())) + 2 * np.repeat(np.arange(j - i), sizes) + 1
    out[at] = letters(buf[lo : int(bounds[j])])
    return out, row


def _counted(codes: np.ndarray, of: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys (of << 24 | code) in order, and how often each occurs."""
    key = np.sort((of.astype(_U) << _U(24)) | codes.astype(_U))
    cut = np.flatnonzero(np.append(True, key[1:] != key[:-1])) if len(key) else np.zeros(0, np.int64)
    return key[cut], np.diff(np.append(cut, len(key)))


def _added(some: tuple[np.ndarray, np.ndarray], more: tuple[np.ndarray, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Keys and counts of both."""
    key, at = np.unique(np.concatenate([some[0], more[0]]), return_inverse=True)
    return key, np.bincount(at, np.concatenate([some[1], more[1]]), len(key)).astype(np.int64)


def _stretch(raw: np.ndarray, s: int, e: int) -> np.ndarray:
    """Bytes s to e of a row's letters between two blanks; a letter's lead byte before s is seen."""
    first = max(s - 1, 0)
    seen = max(first - 1, 0)
    blank = np.full(1, 32, np.uint8)
    return np.concatenate([blank[: s == 0], letters(raw[seen : min(e - 1, len(raw))])[first - seen :], blank[: e >= len(raw) + 2]])


def gram_counts(buf: np.ndarray, bounds: np.ndarray, i: int, j: int, of: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct n-grams of rows i to j as keys (``of`` its row << 24 | code), and how often each occurs."""
    size = int(bounds[j] - bounds[i])
    if j - i > 1 or size <= CHUNK:
        codes, rows = ngrams(*_padded(buf, bounds, i, j))
        return _counted(codes, of[rows])
    raw, got = buf[int(bounds[i]) : int(bounds[j])], (np.zeros(0, _U), np.zeros(0, np.int64))
    for s in range(0, size + 2, CHUNK):
        b = _stretch(raw, s, min(s + CHUNK + 2, size + 2))
        codes, rows = ngrams(b, np.zeros(len(b), np.int64), CHUNK)
        got = _added(got, _counted(codes, of[rows]))
    return got


def _learn(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    held: dict[str, tuple[np.ndarray, np.ndarray]] = {}
    schema = pa.schema([("lang", pa.string()), ("gram", pa.int64()), ("n", pa.int64())])

    def passed() -> Iterator[pa.RecordBatch]:
        for name, (g, c) in held.items():
            yield bs.to_batches(schema, {"lang": [name] * len(g), "gram": g.astype(np.int64), "n": c})
        held.clear()

    for batch in batches:
        buf, bounds, _ = bs.text_buffers(batch.column("text"))
        langs = np.array(batch.column("lang").to_pylist(), object)
        for i, j in bs.row_chunks(bounds, CHUNK):
            names, of = np.unique(langs[i:j].astype(str), return_inverse=True)
            key, n = gram_counts(buf, bounds, i, j, of)
            for k, name in enumerate(names):
                mine = (key >> _U(24)) == _U(k)
                more = key[mine] & _U(0xFFFFFF), n[mine]
                held[name] = _added(held[name], more) if name in held else more
            if sum(len(g) for g, _ in held.values()) > HELD:
                yield from passed()
    yield from passed()
    bs.give_back()


class Profiles:
    """Ranks of n-grams in each language."""

    def __init__(self, rows: list[tuple[str, int, int]]):
        self.langs = sorted({r[0] for r in rows})
        self.grams = np.array(sorted({r[1] for r in rows}), np.int64)
        self.rank = np.full((len(self.grams) + 1, len(self.langs)), PROFILE, np.int32)  # the last row: in no profile
        at = {x: k for k, x in enumerate(self.langs)}
        for lang, gram, rank in rows:
            self.rank[np.searchsorted(self.grams, gram), at[lang]] = rank
        self.known = self.rank < PROFILE

    def distances(self, codes: np.ndarray, rows: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
        """Distance of each row to each language, and the greatest possible distance of each row."""
        return self.distances_of(*_counted(codes, rows), n)

    def distances_of(self, key: np.ndarray, times: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
        """The same from distinct n-grams (row << 24 | code) and how often each occurs."""
        row, gram = (key >> _U(24)).astype(np.int64), (key & _U(0xFFFFFF)).astype(np.int64)
        order = np.lexsort((gram, -times, row))
        row, gram = row[order], gram[order]
        rank = np.arange(len(row)) - np.searchsorted(row, row)
        top = rank < TEXT_PROFILE
        row, gram, rank = row[top], gram[top], rank[top]
        at = np.searchsorted(self.grams, gram)
        at = np.where((at < len(self.grams)) & (self.grams[np.minimum(at, len(self.grams) - 1)] == gram), at, len(self.grams))
        away = np.where(self.known[at], np.abs(self.rank[at] - rank[:, None]), PROFILE)
        out = np.zeros((n, len(self.langs)))
        for k in range(len(self.langs)):
            out[:, k] = np.bincount(row, away[:, k], n)
        return out, PROFILE * np.bincount(row, minlength=n).astype(float)


def _has_letter(raw: np.ndarray) -> bool:
    read = codecs.getincrementaldecoder("utf-8")("replace").decode
    return any(c.isalpha() for s in range(0, len(raw), CHUNK) for c in read(raw[s : s + CHUNK].tobytes()))


def _judge(prof: Profiles | None, buf: np.ndarray, bounds: np.ndarray, nulls: np.ndarray, i: int, j: int, unknown: str = "und") -> tuple[np.ndarray, np.ndarray]:
    """Language and score of rows i to j; ``unknown`` names texts with letters where no language was learnt."""
    key, times = gram_counts(buf, bounds, i, j, np.arange(j - i))
    row, code = (key >> _U(24)).astype(np.int64), key & _U(0xFFFFFF)
    ascii_letters = np.bincount(row[code < 128], minlength=j - i) > 0
    other = np.bincount(row[(code >= 128) & (code < 256)], minlength=j - i) > 0
    ok = ascii_letters & ~nulls[i:j]
    for r in np.flatnonzero(other & ~ascii_letters & ~nulls[i:j]):
        ok[r] = _has_letter(buf[int(bounds[i + r]) : int(bounds[i + r + 1])])
    names, score = np.full(j - i, "und", object), np.zeros(j - i)
    names[ok] = unknown
    if prof and ok.any():
        d, most = prof.distances_of(key, times, j - i)
        names[ok] = np.array(prof.langs, object)[d.argmin(1)[ok]]
        score[ok] = np.clip(1 - d.min(1)[ok] / np.maximum(most[ok], 1), 0, 1)
    return names, score


def _predict(rows: list[tuple[str, int, int]]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        prof = Profiles(rows) if rows else None
        for batch in batches:
            buf, bounds, nulls = bs.text_buffers(batch.column("text"))
            for i, j in bs.row_chunks(bounds, CHUNK):
                names, score = _judge(prof, buf, bounds, nulls, i, j)
                yield bs.to_batches(pa.schema([("id", pa.int64()), ("lang_pred", pa.string()), ("score", pa.float64())]), {"id": batch.column("id").slice(i, j - i), "lang_pred": names.tolist(), "score": score})
        bs.give_back()

    return run


def with_language(docs: DataFrame, profiles: list[tuple[str, int, int]], text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """The rows whose text is in some language (with letters, that is), passed on where they are; all columns stay.

    A null language becomes the predicted one (``mis`` where no language was learnt); others stay as they are.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        prof = Profiles(profiles) if profiles else None
        for batch in batches:
            buf, bounds, nulls = bs.text_buffers(batch.column(batch.schema.get_field_index(text_col)))
            found = np.concatenate([np.zeros(0, object)] + [_judge(prof, buf, bounds, nulls, i, j, "mis")[0] for i, j in bs.row_chunks(bounds, CHUNK)])
            at = batch.schema.get_field_index(lang_col)
            told = batch.column(at)
            if told.null_count:
                told = pc.if_else(told.is_null(), pa.array(found.tolist(), pa.string()).cast(told.type), told)
            yield batch.set_column(at, batch.schema.field(at), told).filter(pa.array(found != "und", pa.bool_()))
        bs.give_back()

    return docs.mapInArrow(run, docs.schema)


def learn_profiles(training: DataFrame, text_col: str = "text", lang_col: str = "lang") -> list[tuple[str, int, int]]:
    """(language, n-gram, rank) rows, PROFILE for each language at most, from all rows of ``training``."""
    rows = training.select(F.col(text_col).cast("string").alias("text"), F.col(lang_col).cast("string").alias("lang")).where("text IS NOT NULL AND lang IS NOT NULL")
    counts = rows.mapInArrow(_learn, "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    # the most frequent of each group first, so that one task of a language sees GROUPS * PROFILE n-grams at most
    counts = counts.withColumn("part", F.pmod("gram", F.lit(GROUPS)))
    for keys in (("lang", "part"), ("lang",)):
        rank = F.row_number().over(Window.partitionBy(*keys).orderBy(F.desc("n"), "gram"))
        counts = counts.withColumn("rank", rank).where(F.col("rank") <= PROFILE)
    return [(r.lang, r.gram, r["rank"] - 1) for r in counts.select("lang", "gram", "rank").collect()]


def identify(docs: DataFrame, profiles: list[tuple[str, int, int]], id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, lang_pred, score) of every row."""
    return docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text")).mapInArrow(_predict(profiles), "id long, lang_pred string, score double")


def held_out(id_col, of: int, rest: int):
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % of == rest, F.lit(False))


def op8_rank_language(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    profiles = learn_profiles(docs.where(~held_out("doc_id", 4, 2)))
    return identify(docs, profiles).select(F.col("id").alias("doc_id"), held_out("id", 4, 2).alias("held_out"), "lang_pred", "score")
