"""Exact inner-product top-k by columnar branch and bound.

Vectors become integers, floor(64 x). Candidates stand in vertical layout: one array per dimension. For a block
of queries the scores of a tile of candidates are summed one block of dimensions after the other; what remains of a
pair is bounded by the product of both vectors' remaining lengths (Cauchy-Schwarz). Once a query has k scores, the
candidates whose sum plus bound stays below its k-th score drop out and the survivors are compacted before the next
block of dimensions. Sums are exact: float32 while all sums stay under 2^24, float64 under 2^53, else Python integers.

Queries go out in blocks of QUERY_BLOCK vectors (a fixed size); every task keeps, for each query of the block, its k
best over all its candidates, and the tasks' lists are merged by one window over k rows per task. With more than one
block the passes' results are written before the next one starts.

Cases: vectors that are null, empty, or hold null or non-finite components take no part; a query meets the vectors of its own
length; with fewer than k candidates all are returned; equal scores are ordered by the smaller
id; repeated ids are candidates each; a query never meets rows of its own id; rows of one id with equal vectors are one query, with
different vectors a query each, with ranks of its own; a score beyond 64 bits is given as the nearest 64-bit number; empty tables give no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from semcloak.llm import bytescan as bs
from semcloak.llm.common import table
from semcloak.runtime import materialise

QUERY_BLOCK = 32768
TILE = 8192
DIMS = 16
SCALE = 64


def _integers(batch: pa.RecordBatch) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """Row numbers and integer vectors (as float64) of the valid rows, by length."""
    col = batch.column("embedding")
    sizes = np.array([len(v) if v.is_valid else -1 for v in col]) if not isinstance(col, pa.ListArray) else np.where(np.asarray(col.is_valid()), np.asarray(col.value_lengths().fill_null(0)), -1)
    flat = np.asarray(col.flatten().cast(pa.float64()).fill_null(np.nan), float)
    start = np.concatenate([[0], np.cumsum(np.maximum(sizes, 0))])
    out = {}
    for width in np.unique(sizes[sizes > 0]).tolist():
        good = np.flatnonzero(sizes == width)
        x = flat[(start[good][:, None] + np.arange(width)).ravel()].reshape(len(good), width)
        ok = np.isfinite(x).all(1)
        if ok.any():
            out[width] = good[ok], np.floor(SCALE * x[ok])
    return out


def _exact_kind(q: np.ndarray, c: np.ndarray):
    most = float(np.abs(q).max(initial=0)) * float(np.abs(c).max(initial=0)) * q.shape[1]
    return np.float32 if most < 2**24 else np.float64 if most < 2**53 else object


class TopK:
    """The k best candidates of each query of a block, over any number of tiles."""

    def __init__(self, ids: np.ndarray, q: np.ndarray, k: int):
        self.ids, self.q, self.k = ids, q, k
        self.best = [(np.zeros(0, np.int64), np.zeros(0, np.int64)) for _ in ids]  # (score, id), best first
        self.floor = np.full(len(ids), -np.inf)
        cuts = range(0, q.shape[1] if q.size else 0, DIMS)
        self.rest_q = {d: np.sqrt((q[:, d:] ** 2).sum(1)) for d in cuts}

    def add(self, ids: np.ndarray, c: np.ndarray) -> None:
        kind = _exact_kind(self.q, c)
        vertical = np.ascontiguousarray(c.T)
        width = c.shape[1]
        rest_c = {d: np.sqrt((c[:, d:] ** 2).sum(1)) for d in range(DIMS, width, DIMS)}
        if kind is object:
            self._merge_all([[sum(int(a) * int(b) for a, b in zip(q, x, strict=True)) for x in c] for q in self.q], ids)
            return
        vertical, q = vertical.astype(kind), self.q.astype(kind)
        for lo in range(0, len(self.ids), 64):
            hi = min(lo + 64, len(self.ids))
            sums = q[lo:hi, :DIMS] @ vertical[:DIMS]
            for r in range(lo, hi):
                s, at = sums[r - lo], None
                for d in range(DIMS, width, DIMS):
                    bound = s + self.rest_q[d][r] * (rest_c[d] if at is None else rest_c[d][at]) * (1 + 1e-6)
                    keep = np.flatnonzero(bound >= self.floor[r] - 0.5)
                    s = s[keep]
                    at = keep if at is None else at[keep]
                    if not len(at):
                        break
                    s = s + q[r, d : d + DIMS] @ vertical[d : d + DIMS, at]
                if at is None:
                    at = np.arange(len(ids))
                if len(at):
                    self._merge(r, s.astype(np.int64), ids[at])

    def _merge_all(self, scores: list[list[int]], ids: np.ndarray) -> None:
        for r, s in enumerate(scores):
            self._merge(r, np.clip(np.array(s, object), -(2**63), 2**63 - 1).astype(np.int64), ids)

    def _merge(self, r: int, s: np.ndarray, ids: np.ndarray) -> None:
        other = (ids != self.ids[r]) & (s >= self.floor[r])
        if not other.any():
            return
        s, ids = np.concatenate([self.best[r][0], s[other]]), np.concatenate([self.best[r][1], ids[other]])
        if len(s) > 4 * self.k:
            least = np.partition(s, len(s) - self.k)[len(s) - self.k]
            s, ids = s[s >= least], ids[s >= least]
        order = np.lexsort((ids, -s))[: self.k]
        self.best[r] = s[order], ids[order]
        if len(order) == self.k:
            self.floor[r] = s[order[-1]]


_PASSED = pa.schema([(name, pa.int64()) for name in ("width", "q", "query_id", "vec_id", "score")])


def _search(asked: dict[int, tuple[np.ndarray, np.ndarray]], k: int):
    """``asked``: ids and vectors of the queries, by length; a query is known by its length and its place in that list."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tops = {width: TopK(ids, q, k) for width, (ids, q) in asked.items()}
        for batch in batches:
            for width, (good, x) in _integers(batch).items():
                if width not in tops:
                    continue
                own = np.asarray(batch.column("id"))[good]
                for i in range(0, len(own), TILE):
                    tops[width].add(own[i : i + TILE], x[i : i + TILE])
        for width, top in tops.items():
            n = np.array([len(s) for s, _ in top.best])
            if n.sum():
                yield bs.to_batches(_PASSED, {"width": np.full(n.sum(), width), "q": np.repeat(np.arange(len(n)), n), "query_id": np.repeat(top.ids, n), "vec_id": np.concatenate([i for _, i in top.best]), "score": np.concatenate([s for s, _ in top.best])})

    return run


def search(vectors: DataFrame, queries: DataFrame, k: int = 20, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """(query_id, rank, vec_id, score): the k best rows of ``vectors`` for each row of ``queries``."""
    pick = lambda df: df.select(F.col(id_col).cast("long").alias("id"), F.col(vector_col).alias("embedding")).where("id IS NOT NULL AND embedding IS NOT NULL")
    asked = pick(queries).distinct()
    n = asked.count()
    blocks = max(1, -(-n // QUERY_BLOCK))
    found = []
    for b in range(blocks):
        part = asked if blocks == 1 else asked.where(F.pmod(F.xxhash64("id", "embedding"), F.lit(blocks)) == b)
        got = part.toArrow().combine_chunks()  # one block: about QUERY_BLOCK vectors
        batch = got.to_batches()[0] if got.num_rows else None
        by_length = {width: (np.asarray(batch.column("id"))[good], q) for width, (good, q) in (_integers(batch) if batch is not None else {}).items()}
        if not by_length:
            continue
        passed = pick(vectors).mapInArrow(_search(by_length, k), "width long, q long, query_id long, vec_id long, score long")
        order = Window.partitionBy("width", "q").orderBy(F.desc("score"), "vec_id")
        ranked = passed.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
        found.append(ranked if blocks == 1 else materialise(ranked, "topk"))
    if not found:
        return vectors.sparkSession.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    return reduce(DataFrame.unionByName, found)


def op2_vertical_topk(spark, sf_dir: str) -> DataFrame:
    vectors = table(spark, sf_dir, "embeddings")
    return search(vectors, vectors.where("vec_id % 20 = 0"))
