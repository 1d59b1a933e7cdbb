"""A Bloom filter over 64-bit ids, of bounded size, that spares rows a shuffle.

It is built in parallel and gathered as at most MOST_BITS / 64 words. It only ever says "surely not" or "maybe": the exact
join that follows on the maybe rows decides, so a filter too small for its ids costs time, never results.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from semcloak.llm import bytescan as bs

MOST_BITS = 1 << 25
_U = np.uint64
_HASHES = 4


def _positions(ids: np.ndarray, bits: int) -> np.ndarray:
    h = bs.mix(ids.astype(np.int64).view(_U) ^ _U(0x2545F4914F6CDD1D))
    step = bs.mix(h ^ _U(0x9E3779B97F4A7C15)) | _U(1)
    return np.stack([((h + _U(k) * step) % _U(bits)).astype(np.int64) for k in range(_HASHES)])


class IdFilter:
    def __init__(self, words: np.ndarray):
        self.words, self.bits = words, 64 * len(words)

    @classmethod
    def of(cls, ids: DataFrame, column: str) -> IdFilter:
        """The filter of all non-null values of a long column."""
        n = ids.count()
        bits = min(MOST_BITS, 1 << max(16, (16 * n).bit_length()))

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            words = np.zeros(bits // 64, _U)
            for batch in batches:
                at = _positions(np.asarray(batch.column(0).drop_null()), bits).ravel()
                np.bitwise_or.at(words, at >> 6, _U(1) << (at & 63).astype(_U))
            some = np.flatnonzero(words)
            yield bs.to_batches(pa.schema([("at", pa.int64()), ("word", pa.int64())]), {"at": some, "word": words[some].view(np.int64)})

        found = ids.select(F.col(column).cast("long")).mapInArrow(run, "at long, word long").groupBy("at").agg(F.bit_or("word").alias("word")).toArrow()
        words = np.zeros(bits // 64, np.int64)
        if found.num_rows:
            words[np.asarray(found.column("at").combine_chunks())] = np.asarray(found.column("word").combine_chunks())
        return cls(words.view(_U))

    def maybe(self, ids: pa.Array) -> np.ndarray:
        """Mask of the ids that may be among the filter's; nulls may."""
        known = np.asarray(ids.is_valid())
        at = _positions(np.asarray(ids.fill_null(0)), self.bits)
        hit = np.ones(len(ids), bool)
        for p in at:
            hit &= ((self.words[p >> 6] >> (p & 63).astype(_U)) & _U(1)).astype(bool)
        return hit | ~known

    def rows(self, df: DataFrame, column: str, maybe: bool) -> DataFrame:
        """The rows of ``df`` whose id may be (or surely is not) among the filter's."""

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                mask = self.maybe(batch.column(batch.schema.get_field_index(column)).cast(pa.int64()))
                yield batch.filter(pa.array(mask if maybe else ~mask))
            bs.give_back()

        return df.mapInArrow(run, df.schema)
