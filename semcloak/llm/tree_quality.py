"""Text quality by histogram gradient-boosted trees over document statistics.

Statistics of a whole text (see NAMES) come from vectorised passes over its bytes. Trees are grown level by level
on binned statistics: at every level one histogram of gradients and second derivatives per (node, statistic,
bin), the best split by gain, leaves by Newton steps. A fitted model is a set of flat arrays (statistic, cut, left
child, value) that all rows walk through together, one level at a time.

Learning reads labels through a bounded sample of labelled rows: at most ``max_rows``, those with the least hash of
their id and text, so that it does not depend on row order. The bound holds for labels and again for the labelled texts.

Cases: null and empty texts have all statistics 0 and are scored like any other; null ids stay; rows without
a label are scored and teach nothing; with no labels, or one class alone, the score is the label mean (0.5 with none);
repeated label rows and repeated ids count as often as they occur, within the bound; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from semcloak.llm import bytescan as bs
from semcloak.llm.common import table
from semcloak.llm.rank_language import held_out

NAMES = (
    "log_bytes", "log_words", "mean_word", "letter_share", "beyond_ascii_share", "digit_share", "upper_share", "space_share", "line_share", "comma_share",
    "stop_share", "symbol_share", "bar_share", "distinct_word_share", "commonest_word_share", "repeated_pair_share", "short_word_share", "long_word_share",
    "log_mean_line", "repeated_line_share", "words_ending_in_symbol", "capital_word_share",
)

_GROUP = np.zeros(256, np.int64)  # 0 other symbols
for _k, _chars in enumerate((range(97, 123), range(65, 91), range(48, 58), range(128, 256), (32, 9, 11, 12, 13), (10,), (44,), (46, 33, 63), (124,)), 1):
    _GROUP[list(_chars)] = _k
_LINES = np.ones(256, bool)
_LINES[10] = False


def _repeated(keys: np.ndarray, rows: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys of each row, and the count of its commonest key."""
    order = np.lexsort((keys, rows))
    k, r = keys[order], rows[order]
    if not len(k):
        return np.zeros(n), np.zeros(n)
    cut = np.flatnonzero(np.append(True, (k[1:] != k[:-1]) | (r[1:] != r[:-1])))
    times = np.diff(np.append(cut, len(k)))
    most = np.zeros(n)
    np.maximum.at(most, r[cut], times)
    return np.bincount(r[cut], minlength=n).astype(float), most


def statistics(buf: np.ndarray, bounds: np.ndarray, i: int, j: int) -> np.ndarray:
    """One row of NAMES for each text of rows i to j."""
    n, lo = j - i, int(bounds[i])
    raw = buf[lo : int(bounds[j])]
    size = np.diff(bounds[i : j + 1]).astype(float)
    row_of_byte = np.repeat(np.arange(n), size.astype(np.int64))
    kinds = np.bincount(row_of_byte * 10 + _GROUP[raw], minlength=n * 10).reshape(n, 10).astype(float)
    words = bs.Words(buf, bounds, i, j, bs.SPACE_SEPARATED)
    lines = bs.Words(buf, bounds, i, j, _LINES)
    w, row = words.counts().astype(float), words.row_of_word()
    length = words.ends - words.starts
    per = lambda mask: np.bincount(row[mask], minlength=n)
    share = lambda a, b: a / np.maximum(b, 1)
    distinct, common = _repeated(words.hash, row, n)
    pairs, pair_rows = words.grams(2)
    pairs_distinct, _ = _repeated(pairs, pair_rows, n)
    lines_distinct, _ = _repeated(lines.hash, lines.row_of_word(), n)
    n_pairs, n_lines = np.bincount(pair_rows, minlength=n), lines.counts()
    last = _GROUP[words.bytes[words.ends - 1]] if len(length) else np.zeros(0, np.int64)
    first = raw[words.starts] if len(length) else np.zeros(0, np.uint8)
    out = [
        np.log1p(size), np.log1p(w), share(np.bincount(row, length, n), w), share(kinds[:, 1] + kinds[:, 2], size), share(kinds[:, 4], size), share(kinds[:, 3], size),
        share(kinds[:, 2], size), share(kinds[:, 5], size), share(kinds[:, 6], size), share(kinds[:, 7], size), share(kinds[:, 8], size), share(kinds[:, 0], size), share(kinds[:, 9], size),
        share(distinct, w), share(common, w), 1 - share(pairs_distinct, n_pairs), share(per(length <= 2), w), share(per(length >= 12), w), np.log1p(share(size, n_lines)),
        1 - share(lines_distinct, n_lines), share(per(last == 0), w), share(per((first >= 65) & (first <= 90)), w),
    ]
    return np.where(size[:, None] > 0, np.column_stack(out), 0.0)


class Model:
    """Boosted trees in flat arrays: node -> statistic, cut, left child (right is the next one), value at leaves."""

    def __init__(self, start: float, depth: int, roots: list[int], stat: list[int], cut: list[float], left: list[int], value: list[float]):
        self.start, self.depth = start, depth
        self.roots, self.stat, self.left = np.array(roots, np.int64), np.array(stat, np.int64), np.array(left, np.int64)
        self.cut, self.value = np.array(cut, float), np.array(value, float)

    def scores(self, x: np.ndarray) -> np.ndarray:
        if not len(self.roots) or not len(x):
            return np.full(len(x), 1 / (1 + np.exp(-self.start)))
        total = np.full(len(x), self.start)
        rows = np.arange(len(x))[:, None]
        for k in range(0, len(self.roots), 16):
            node = np.broadcast_to(self.roots[k : k + 16], (len(x), len(self.roots[k : k + 16]))).copy()
            for _ in range(self.depth):
                node = self.left[node] + (x[rows, self.stat[node]] > self.cut[node])  # a leaf is its own left child, its cut infinite
            total += self.value[node].sum(1)
        return 1 / (1 + np.exp(-total))


def fit(x: np.ndarray, y: np.ndarray, trees: int = 120, depth: int = 4, rate: float = 0.15, bins: int = 48, ridge: float = 1.0, least: float = 4.0) -> Model:
    n, m = x.shape
    mean = float(y.mean()) if n else 0.5
    if not n or mean in (0.0, 1.0):
        mean = min(max(mean, 1e-6), 1 - 1e-6)
        return Model(float(np.log(mean / (1 - mean))), 0, [], [], [], [], [])
    start = float(np.log(mean / (1 - mean)))
    cuts = [np.unique(np.quantile(x[:, k], np.linspace(0, 1, bins + 1)[1:-1])) for k in range(m)]
    binned = np.column_stack([np.searchsorted(c, x[:, k], "left") for k, c in enumerate(cuts)])
    total = np.full(n, start)
    roots, stat, cut, left, value = [], [], [], [], []

    def new() -> int:
        stat.append(0)
        cut.append(np.inf)
        left.append(len(left))
        value.append(0.0)
        return len(stat) - 1

    flat = binned + np.arange(m) * bins
    for _ in range(trees):
        p = 1 / (1 + np.exp(-total))
        g, h = p - y, p * (1 - p)
        root = new()
        roots.append(root)
        node, live = np.full(n, root), {root: np.arange(n)}
        for level in range(depth + 1):
            nxt: dict[int, np.ndarray] = {}
            for at, rows in live.items():
                value[at] = -rate * g[rows].sum() / (h[rows].sum() + ridge)
                if level == depth or len(rows) < 2:
                    continue
                at_bins = flat[rows].ravel()
                gs = np.bincount(at_bins, np.repeat(g[rows], m), m * bins).reshape(m, bins).cumsum(1)
                hs = np.bincount(at_bins, np.repeat(h[rows], m), m * bins).reshape(m, bins).cumsum(1)
                ga, ha = gs[:, -1:], hs[:, -1:]
                gain = gs**2 / (hs + ridge) + (ga - gs) ** 2 / (ha - hs + ridge) - ga**2 / (ha + ridge)
                gain[(hs < least / 4) | (ha - hs < least / 4)] = -1
                k, b = divmod(int(gain.argmax()), bins)
                if gain[k, b] <= 1e-6 or b >= len(cuts[k]):
                    continue
                lo, hi = new(), new()
                stat[at], cut[at], left[at] = k, float(cuts[k][b]), lo
                right = binned[rows, k] > b
                nxt[lo], nxt[hi] = rows[~right], rows[right]
                node[nxt[lo]], node[nxt[hi]] = lo, hi
            live = nxt
        total += np.array(value)[node]
    inner = np.array([l != k for k, l in enumerate(left)])
    flat_value = np.where(inner, 0.0, value)
    return Model(start, depth, roots, stat, cut, left, flat_value.tolist())


def _score(model: Model):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            buf, bounds, _ = bs.text_buffers(batch.column("text"))
            for i, j in bs.row_chunks(bounds):
                yield bs.to_batches(pa.schema([("id", pa.int64()), ("score", pa.float64())]), {"id": batch.column("id").slice(i, j - i), "score": model.scores(statistics(buf, bounds, i, j))})

    return run


def _measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        buf, bounds, _ = bs.text_buffers(batch.column("text"))
        for i, j in bs.row_chunks(bounds):
            x = statistics(buf, bounds, i, j)
            yield bs.to_batches(_MEASURED, {"h": batch.column("h").slice(i, j - i), "label": batch.column("label").slice(i, j - i), "x": bs.list_array(x.ravel(), np.full(j - i, x.shape[1]), pa.float64())})


_MEASURED = pa.schema([("h", pa.int64()), ("label", pa.int64()), ("x", pa.list_(pa.float64()))])


def learn(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", max_rows: int = 8000) -> Model:
    """Fit on at most ``max_rows`` labelled rows. ``labels`` holds only rows that may be learnt from."""
    chosen = labels.select(F.col(id_col).alias("id"), F.col(label_col).cast("long").alias("label")).where("id IS NOT NULL AND label IN (0, 1)").orderBy(F.xxhash64("id"), "id", "label").limit(max_rows)
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text")).join(F.broadcast(chosen), "id").select(F.xxhash64("id", "text").alias("h"), "label", "text")  # at most max_rows labels are sent
    # an id may stand on any number of rows: the bound holds again for what reaches the driver
    got = rows.mapInArrow(_measure, "h long, label long, x array<double>").orderBy("h", "label").limit(max_rows).toArrow()
    y = np.asarray(got.column("label").combine_chunks()).astype(float) if got.num_rows else np.zeros(0)
    x = np.asarray(got.column("x").combine_chunks().flatten()).reshape(-1, len(NAMES)) if got.num_rows else np.zeros((0, len(NAMES)))
    order = np.lexsort((*x.T, y)) if len(y) else np.zeros(0, np.int64)  # row order does not matter
    return fit(x[order], y[order])


def score(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, score) of every row."""
    return docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text")).mapInArrow(_score(model), "id long, score double")


def op4_tree_quality(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = learn(docs, table(spark, sf_dir, "labels").where(~held_out("doc_id", 5, 0)))
    return score(docs, model).select(F.col("id").alias("doc_id"), held_out("id", 5, 0).alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))
