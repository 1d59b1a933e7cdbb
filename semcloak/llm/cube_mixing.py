"""Mixing sources to target weights by cube-method balanced sampling.

Targets: sources in code point order (null last) weigh 1, 2, 3, 1, 2, 3, ... and share all words; a target stops
at CAP times its source's words, the excess being shared again by weight until none is above.

A source with target / size = r takes every document floor(r) times, and one time more with probability
f = r - floor(r). The flight phase of the cube method moves these probabilities inside the null space of the
constraints "expected number of documents" and "expected number of words" until at most as many as there are
constraints stay fractional; it runs on blocks of BLOCK documents of one source, then on blocks of what the
blocks left, until one block per source is left, where the flight stops at LANDING documents. That small landing problem is
settled by the subset whose words come nearest to what is due, ties by count and then by order.

Random signs come from hashes of row content, so that reruns agree whatever the partitioning.

Cases: null text has size 0; sources of size 0 have target 0 and take nothing; an empty table gives no rows;
repeated rows are decided one by one (told apart by their rank among equals); null ids are allowed; extra columns
are ignored by ``plan_mix``.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from semcloak.llm.common import row_key, table
from semcloak.runtime import materialise

CAP = 3
BLOCK = 2048
#: Documents of a source that the landing phase settles at most.
LANDING = 14
EPS = 1e-9
_WORD = "[^\\x20\\x09-\\x0D]+"


def word_count(text: str):
    return F.coalesce(F.regexp_count(F.col(text), F.lit(_WORD)).cast("long"), F.lit(0).cast("long"))


def source_targets(sizes: DataFrame, cap: int = CAP) -> DataFrame:
    """(source, n, source_size, target): one row per source. Input (source, size).

    The excess of sources that are full is shared again until no further one is. Sources may be many: their places in the order are counted
    in ranges, and each round is one aggregate, so that only a number per range and a few sums come to the driver.
    """
    order = F.col("source").asc_nulls_last()
    per = sizes.groupBy("source").agg(F.count("*").alias("n"), F.sum("size").alias("source_size"))
    per = materialise(per.repartitionByRange(order).withColumn("range", F.spark_partition_id()), "sources")
    starts, before = [], 0
    for r in per.groupBy("range").count().orderBy("range").collect():
        starts.append((r["range"], before))
        before += r["count"]
    start = F.broadcast(per.sparkSession.createDataFrame(starts, "range int, before long"))
    nth = F.col("before") + F.row_number().over(Window.partitionBy("range").orderBy(order)) - 1
    w = materialise(per.join(start, "range").withColumn("weight", nth % 3 + 1).withColumn("most", cap * F.col("source_size")).drop("range", "before"), "weights")
    full, n_full, level = F.lit(False), -1, 0.0
    while True:
        got = w.agg(F.sum("source_size").alias("total"), F.count_if(full).alias("n"), F.sum(F.when(full, F.col("most"))).alias("most"), F.sum(F.when(~full, F.col("weight"))).alias("weights")).first()
        if got.n == n_full or not got.weights:
            break
        n_full, level = got.n, (got.total - (got.most or 0)) / got.weights
        full = F.col("most") <= level * F.col("weight")
    return w.select("source", "n", "source_size", F.when(full, F.col("most").cast("double")).otherwise(level * F.col("weight")).alias("target"))


def flight(prob: np.ndarray, costs: np.ndarray, rng: np.random.Generator, leave: int = 0) -> np.ndarray:
    """Move ``prob`` inside the null space of sum(prob * costs), two constraints, until at most two entries, or
    at most ``leave`` ones, are fractional."""
    p = prob.astype(float).copy()
    queue = [i for i in range(len(p)) if EPS < p[i] < 1 - EPS]
    n_open, nxt, hand = len(queue), 3, queue[:3]
    while len(hand) == 3 and n_open > leave:
        c = costs[:, hand]
        u = np.cross(c[0], c[1])
        if np.abs(u).max() <= 1e-12 * max(1.0, np.abs(c).max()):
            u = np.array([1.0, -1.0, 0.0])  # all three cost the same
        u = u / np.abs(u).max()
        q = p[hand]
        with np.errstate(divide="ignore", invalid="ignore"):
            up = np.where(u > 0, (1 - q) / u, np.where(u < 0, -q / u, np.inf)).min()
            down = np.where(u < 0, (q - 1) / u, np.where(u > 0, q / u, np.inf)).min()
        q = q + up * u if rng.random() * (up + down) < down else q - down * u
        p[hand] = q = np.where(q < EPS, 0.0, np.where(q > 1 - EPS, 1.0, q))
        stay = [i for i, x in zip(hand, q, strict=True) if 0.0 < x < 1.0]
        n_open -= 3 - len(stay)
        more = queue[nxt : nxt + 3 - len(stay)]
        nxt += len(more)
        hand = stay + more
    return p


def landing(prob: np.ndarray, sizes: np.ndarray, due: float) -> np.ndarray:
    """Settle the few fractional entries: the subset whose words come nearest to ``due``, ties by count and order."""
    open_ = np.flatnonzero((prob > 0) & (prob < 1))
    out = np.round(prob)
    if len(open_):
        subsets = (np.arange(1 << len(open_))[:, None] >> np.arange(len(open_))) & 1
        words = np.abs(subsets @ sizes[open_] - due)
        count = np.abs(subsets.sum(1) - prob[open_].sum())
        out[open_] = subsets[np.lexsort((np.arange(len(subsets)), count, words))[0]]
    return out


def _seed(keys: np.ndarray) -> int:
    return int(np.bitwise_xor.reduce(keys.astype(np.int64).view(np.uint64) * np.uint64(0x9E3779B97F4A7C15))) if len(keys) else 0


def _fly(land: bool):
    """The flight phase over one block of one source; with ``land`` the landing phase after it."""

    def run(block: pa.Table) -> pa.Table:
        u, size = np.asarray(block.column("u")), np.asarray(block.column("size")).astype(float)
        order = np.lexsort((size, u))
        block, u, size = block.take(pa.array(order)), u[order], size[order]
        p = flight(np.asarray(block.column("p")), np.vstack([np.ones(len(size)), size]), np.random.default_rng(_seed(u)), LANDING if land else 0)
        if land:
            open_ = (p > 0) & (p < 1)
            p = landing(p, size, float((p * size)[open_].sum()))
        return block.set_column(block.schema.get_field_index("p"), "p", pa.array(p))

    return run


def mix_counts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", key_cols: tuple[str, ...] | None = None) -> DataFrame:
    """One row per row of ``docs``: (id, size, source, source_size, target, copies, taken, rk).

    ``rk`` hashes ``key_cols`` (by default id, text and source), by which rows can be found again.
    """
    base = docs.select(F.col(id_col).alias("id"), word_count(text_col).alias("size"), F.col(source_col).cast("string").alias("source"), row_key(*(key_cols or (id_col, text_col, source_col))).alias("rk"))
    units = materialise(
        base.groupBy("rk", "id", "size", "source").agg(F.count("*").alias("m")).select("id", "size", "source", "rk", F.explode(F.sequence(F.lit(1).cast("long"), "m")).alias("nth")).withColumn("u", F.xxhash64("rk", "nth")), "units"
    )
    targets = source_targets(units)
    ratio = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(0.0)
    s = targets.select(F.col("source").alias("of"), "n", "source_size", "target", ratio.alias("r"))
    s = materialise(s.withColumn("whole", F.floor(F.col("r") + EPS).cast("long")).withColumn("p", F.greatest(F.lit(0.0), F.col("r") - F.col("whole"))), "targets")
    units = units.join(s, units.source.eqNullSafe(s["of"])).select("id", "size", "source", "rk", "u", "source_size", "target", "whole", "p", F.pmod("u", F.ceil(F.col("n") / BLOCK)).alias("block"))
    is_open = (F.col("p") > EPS) & (F.col("p") < 1 - EPS)
    settled = [units.where(~is_open)]
    blocks = s.agg(F.max(F.ceil(F.col("n") / BLOCK)).alias("m")).first().m or 1
    moving = units.where(is_open)
    while True:
        moved = materialise(moving.groupBy("source", "block").applyInArrow(_fly(land=blocks <= 1), units.schema), "flight")
        settled.append(moved.where(~is_open))
        if blocks <= 1:
            break
        # each block left two open units at most
        moving = moved.where(is_open).withColumn("block", F.floor(F.col("block") / (BLOCK // 2)).cast("long"))
        blocks = -(-blocks // (BLOCK // 2))
    out = reduce(DataFrame.unionByName, settled)
    copies = (F.col("whole") + F.round("p").cast("long")).alias("copies")
    return out.select("id", "size", "source", "source_size", "target", copies, "rk").withColumn("taken", F.col("copies") * F.col("size"))


def mixed_documents(docs: DataFrame, **names) -> DataFrame:
    """The mix itself: every row of ``docs`` as many times as it is taken."""
    key = tuple(docs.columns)
    times = mix_counts(docs, key_cols=key, **names).groupBy(F.col("rk").alias("__rk")).agg(F.sum("copies").alias("__copies")).where("__copies > 0")
    times = materialise(times, "times")  # merged at every size: what is kept of a source is no small share of its rows
    rows = docs.withColumn("__rk", row_key(*key))
    # equal rows share one count, so each stands once here
    first = rows.groupBy("__rk").agg(F.count("*").alias("__m")).where("__m > 1")
    several = materialise(first, "several")
    plain = rows if several.isEmpty() else rows.join(several, "__rk", "left_anti").unionByName(rows.join(several, "__rk", "left_semi").dropDuplicates(["__rk"]))
    taken = plain.join(times.hint("merge"), "__rk").withColumn("__nth", F.explode(F.sequence(F.lit(1).cast("long"), "__copies")))
    return taken.select(*[F.col(f"`{c}`") for c in docs.columns])


def op7_cube_mixing(spark, sf_dir: str) -> DataFrame:
    out = mix_counts(table(spark, sf_dir, "documents"))
    return out.select(F.col("id").alias("doc_id"), "size", "source_size", "target", "taken")
