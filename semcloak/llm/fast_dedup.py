"""Near-duplicate classes by fast similarity sketching, banding and exact verification.

A text's set holds its distinct k-word shingles (A-Z lower-cased, words split at ASCII white space).
The sketch has T coordinates. In round i < T every shingle is thrown into one random coordinate with a
random value; in round T + b every shingle is thrown into coordinate b, so that each coordinate of a
non-empty set is filled at the latest after 2T rounds. A coordinate keeps the first round's least value.
Bands of ROWS coordinates bring candidates together; links are confirmed on the full sets.

Steps, none of which emits all pairs of a group or gathers a group in one task:

1. one pass over the texts gives set size, set digest, sketch and band keys; the table is written;
2. rows with equal sets collapse to a class (aggregated minimum, joined back); a class is a vertex, and of a class with
   several rows one set is read;
3. each band bucket links its members to its smallest member; pairs are verified once;
4. connected components by repeated minimum propagation with pointer jumping over written tables;
5. buckets that still hold several components are cut into bounded blocks; block pairs first compare sketches alone, which
   names the members that may reach the threshold with a member of another component; only these members' sets are then dealt
   to block pairs, where links are confirmed on the full sets.

A pair at the threshold shares no band with probability (1 - t^ROWS)^BANDS, about 1.2e-5 at t = 0.8. Step 5 leaves out a pair whose
sketches agree five standard deviations below the threshold, which a pair at the threshold does with probability 3e-7.

Cases: null or empty text, or no word: set empty, linked with nothing, kept. Fewer than k words: the whole
sequence is the one shingle. Rows that share an id are judged by their own sets, each. A row with a null id that has a set gets
the class of an equal set if there is one, else null; null ids start no class. Extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from semcloak.llm import bytescan as bs
from semcloak.llm.common import row_key, table
from semcloak.llm.idfilter import IdFilter
from semcloak.runtime import drop, materialise

_U = np.uint64
ROWS, BANDS = 7, 48
COORDS = ROWS * BANDS
#: Coordinates (their low 16 bits) that are kept for estimates.
KEPT = 128
#: Shingles of a block of bucket members, about.
BLOCK = 400_000
#: Members of a block whose sketches alone are compared, about.
MEMBERS = 8192


def shingle_sets(words: bs.Words, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes of each row, sorted within rows, and the number of each row."""
    grams, rows = words.grams(k)
    counts = words.counts()
    short = np.flatnonzero((counts > 0) & (counts < k))
    if len(short):
        extra = np.array([bs.mix(np.array([_fold(words.hash[words.first[r] : words.first[r + 1]])], _U))[0] for r in short], _U)
        grams, rows = np.concatenate([grams, extra]), np.concatenate([rows, short])
    order = np.lexsort((grams, rows))
    grams, rows = grams[order], rows[order]
    if len(grams):
        new = np.ones(len(grams), bool)
        new[1:] = (grams[1:] != grams[:-1]) | (rows[1:] != rows[:-1])
        grams, rows = grams[new], rows[new]
    return grams, np.bincount(rows, minlength=words.n_rows).astype(np.int64)


def _fold(hashes: np.ndarray) -> int:
    h = len(hashes)
    for x in hashes:
        h = (h * 0xD6E8FEB86659FD93 + int(x)) % 2**64
    return h


def sketches(grams: np.ndarray, counts: np.ndarray, coords: int = COORDS) -> np.ndarray:
    """Fast similarity sketch of each row's set: one uint64 per coordinate (round in the top byte's place)."""
    n = len(counts)
    out = np.full(n * coords, np.iinfo(_U).max, _U)
    rows = np.repeat(np.arange(n), counts)
    todo, g, full = counts > 0, grams, np.iinfo(_U).max
    for i in range(2 * coords):
        if not len(g):
            break
        h = bs.mix(g + _U((i + 1) * 0x9E3779B97F4A7C15 % 2**64))
        b = (h >> _U(40)) % _U(coords) if i < coords else np.full(len(h), i - coords, _U)
        value = (_U(i) << _U(54)) | (bs.mix(h) >> _U(10))
        np.minimum.at(out, rows * coords + b.astype(np.int64), value)
        todo = todo & (out.reshape(n, coords) == full).any(1)
        if not todo.any():
            break
        keep = todo[rows]
        g, rows = g[keep], rows[keep]
    return out.reshape(n, coords)


def band_keys(sk: np.ndarray, rows: int = ROWS) -> np.ndarray:
    n, coords = sk.shape
    h = np.zeros((n, coords // rows), _U)
    for r in range(rows):
        h = bs.mix(h * _U(0xD6E8FEB86659FD93) + sk[:, r::rows])
    return bs.mix(h + np.arange(coords // rows, dtype=_U) * _U(0xC2B2AE3D27D4EB4F))


def _digests(grams: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two order-free 64-bit digests of each row's set."""
    first = np.concatenate([[0], np.cumsum(counts)])
    out = []
    for salt in (0, 0x5851F42D4C957F2D):
        sums = np.concatenate([np.zeros(1, _U), np.cumsum(bs.mix(grams ^ _U(salt)))])
        out.append((sums[first[1:]] - sums[first[:-1]]).view(np.int64))
    return out[0], out[1]


_SKETCH = T.StructType([T.StructField("id", T.LongType()), T.StructField("rk", T.StructType([T.StructField("a", T.LongType()), T.StructField("b", T.LongType())])), T.StructField("n", T.LongType()), T.StructField("s1", T.LongType()), T.StructField("s2", T.LongType()), T.StructField("bands", T.ArrayType(T.LongType())), T.StructField("sk", T.BinaryType())])


def _sketch_batches(k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            buf, bounds, _ = bs.text_buffers(batch.column("text"))
            for i, j in bs.row_chunks(bounds):
                grams, counts = shingle_sets(bs.Words(buf, bounds, i, j, bs.SPACE_SEPARATED), k)
                s1, s2 = _digests(grams, counts)
                sk = sketches(grams, counts)
                keys = band_keys(sk)
                some = counts > 0
                yield bs.to_batches(
                    pa.schema([("id", pa.int64()), ("rk", batch.schema.field("rk").type), ("n", pa.int64()), ("s1", pa.int64()), ("s2", pa.int64()), ("bands", pa.list_(pa.int64())), ("sk", pa.binary())]),
                    {
                        "id": batch.column("id").slice(i, j - i),
                        "rk": batch.column("rk").slice(i, j - i),
                        "n": counts,
                        "s1": s1,
                        "s2": s2,
                        "bands": bs.list_array(keys[some].ravel().view(np.int64), np.where(some, keys.shape[1], 0), pa.int64()),
                        "sk": [row.tobytes() if ok else b"" for row, ok in zip((sk[:, :KEPT] & _U(0xFFFF)).astype(np.uint16), some)],
                    },
                )
        bs.give_back()

    return run


def _set_batches(k: int, wanted: IdFilter):
    """Sets, with their digests, of the rows whose id may be wanted."""
    schema = pa.schema([("name", pa.int64()), ("n", pa.int64()), ("s1", pa.int64()), ("s2", pa.int64()), ("grams", pa.list_(pa.int64()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            batch = batch.filter(pa.array(wanted.maybe(batch.column("name"))))
            buf, bounds, _ = bs.text_buffers(batch.column("text"))
            for i, j in bs.row_chunks(bounds):
                grams, counts = shingle_sets(bs.Words(buf, bounds, i, j, bs.SPACE_SEPARATED), k)
                s1, s2 = _digests(grams, counts)
                yield bs.to_batches(schema, {"name": batch.column("name").slice(i, j - i), "n": counts, "s1": s1, "s2": s2, "grams": bs.list_array(grams.view(np.int64), counts, pa.int64())})
        bs.give_back()

    return run


def _verified(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b) whose full sets reach the threshold."""
    left = sets.select(F.col("v").alias("a"), F.col("grams").alias("ga"))
    right = sets.select(F.col("v").alias("b"), F.col("grams").alias("gb"))
    both = F.size(F.array_intersect("ga", "gb"))
    return pairs.join(left, "a").join(right, "b").where(100 * both >= percent * (F.size("ga") + F.size("gb") - both)).select("a", "b")


def components(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    """(v, comp) with comp the least vertex reachable, for every vertex; edges (a, b) in any order.

    Each round lowers a vertex's label to the least of its neighbours' labels (both directions, minimum
    aggregated before the shuffle), hooks the old label to the new one, and jumps pointers. Rounds run on
    written tables, so their joins know real sizes and hot vertices can be split by the adaptive planner.
    """
    links = materialise(edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).where("a <> b").distinct(), "links")
    label = materialise(links.groupBy(F.col("a").alias("v")).agg(F.least(F.col("a"), F.min("b")).alias("comp")), "labels")
    while True:
        at = label.select(F.col("v").alias("b"), F.col("comp").alias("cb"))
        own = label.select(F.col("v").alias("a"), F.col("comp").alias("ca"))
        across = links.join(at, "b").select("a", "cb").groupBy("a").agg(F.min("cb").alias("cb"))
        step = materialise(own.join(across, "a").select("a", "ca", F.least("ca", "cb").alias("low")), "step")
        # the old label's root learns of the lowest label any of its vertices has met
        hooks = materialise(step.where("low < ca").groupBy(F.col("ca").alias("v")).agg(F.min("low").alias("hook")), "hooks")
        if hooks.isEmpty():
            drop(step, hooks, links)
            return vertices.join(label, "v", "left").select("v", F.coalesce("comp", "v").alias("comp"))
        met = step.select(F.col("a").alias("v"), "low").join(hooks, "v", "left").select("v", F.least("low", F.coalesce("hook", "low")).alias("comp"))
        met = materialise(met, "met")
        jump = met.select(F.col("v").alias("comp"), F.col("comp").alias("up"))
        old, label = label, materialise(met.join(jump, "comp", "left").select("v", F.least("comp", F.coalesce("up", "comp")).alias("comp")), "labels")
        drop(old, step, hooks, met)


def _block_pairs(percent: int):
    """Members of one bucket's two blocks -> links between different components, confirmed on the full sets.

    Components that a link joins count as one from then on, so at most one link a member is returned.
    """
    t = percent / 100
    need = KEPT * t - 5 * (KEPT * t * (1 - t)) ** 0.5

    def run(table: pa.Table) -> pa.Table:
        v, comp, n, side = (np.asarray(table.column(c).combine_chunks()) for c in ("v", "comp", "n", "side"))
        sk = np.frombuffer(b"".join(table.column("sk").to_pylist()), np.uint16).reshape(len(v), KEPT)
        flat = np.unique(np.asarray(table.column("grams").combine_chunks().flatten()), return_inverse=True)[1]
        first = np.concatenate([[0], np.cumsum(n)])
        mark = np.zeros(int(flat.max(initial=0)) + 1, bool)
        comp = np.unique(comp, return_inverse=True)[1]
        right = np.flatnonzero(side & 2)
        a, b = [], []
        for x in np.flatnonzero(side & 1):
            y = right[(comp[right] != comp[x]) & ((v[right] > v[x]) | (side[right] != 3))]
            y = y[100 * np.minimum(n[y], n[x]) >= percent * np.maximum(n[y], n[x])]
            y = y[(sk[y] == sk[x]).sum(1) >= need]
            if not len(y):
                continue
            own = flat[first[x] : first[x + 1]]
            mark[own] = True
            both = np.add.reduceat(mark[flat], first[:-1])[y] if 8 * len(y) > len(v) else np.array([mark[flat[first[z] : first[z + 1]]].sum() for z in y])
            mark[own] = False
            for z in y[100 * both >= percent * (n[x] + n[y] - both)]:
                if comp[z] != comp[x]:
                    a.append(v[x])
                    b.append(v[z])
                    comp[comp == comp[z]] = comp[x]
        return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64())})

    return run


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", k: int = 5, percent: int = 80) -> DataFrame:
    """(id, n_shingles, component_id, kept) of each row of ``docs``, beside nothing else."""
    return _judged(docs, id_col, text_col, k, percent).select("id", "n_shingles", "component_id", "kept")


def _judged(docs: DataFrame, id_col: str, text_col: str, k: int, percent: int) -> DataFrame:
    """As near_duplicates, with each row's key ``rk`` (of id and text) and the vertex ``comp`` that names its component."""
    base = docs.select(F.col(id_col).cast("long").alias("id"), row_key(id_col, text_col).alias("rk"), F.col(text_col).cast("string").alias("text"))
    full = materialise(base.mapInArrow(_sketch_batches(k), _SKETCH), "sketch")
    # equal sets are one class, named by its least id
    classes = materialise(full.where("n > 0 AND id IS NOT NULL").groupBy("s1", "s2", "n").agg(F.min("id").alias("name"), F.first("bands").alias("bands"), F.first("sk").alias("sk")), "classes")
    sk = materialise(full.select("id", "rk", "n", "s1", "s2"), "digests")
    drop(full)
    classes, shared_names = _vertices(classes)
    buckets = classes.select("v", "n", F.explode("bands").alias("key"))
    firsts = materialise(buckets.groupBy("key").agg(F.min("v").alias("a"), F.min_by("n", "v").alias("na"), F.max("v").alias("z")).where("a < z").drop("z"), "firsts")
    shared = materialise(buckets.join(firsts, "key"), "shared")
    close = 100 * F.least("n", "na") >= percent * F.greatest("n", "na")
    pairs = materialise(shared.where((F.col("v") != F.col("a")) & close).select("a", F.col("v").alias("b")).distinct(), "pairs")
    ids = materialise(classes.select("v", "name", "s1", "s2", "n").join(shared.select("v").distinct(), "v", "left_semi"), "ids")
    drop(firsts)
    texts = base.where("id IS NOT NULL").select(F.col("id").alias("name"), "text")
    sets = texts.mapInArrow(_set_batches(k, IdFilter.of(ids, "name")), "name long, n long, s1 long, s2 long, grams array<long>").where("n > 0")
    # one set of each class, however many rows stand for it
    sets = materialise(sets.join(ids, ["name", "s1", "s2", "n"]).groupBy("v").agg(F.first("grams").alias("grams")), "sets")
    edges = materialise(_verified(pairs, sets, percent), "edges")
    comp = materialise(components(ids.select("v"), edges), "comp")
    if more := _across(shared, comp, classes, sets, percent):
        drop(comp)
        comp = materialise(components(ids.select("v"), edges.unionByName(more)), "comp")
        drop(more)
    drop(shared, pairs, sets, edges)
    named = classes.select("s1", "s2", "n", "v", "name").join(comp, "v", "left").select("s1", "s2", "n", "name", F.coalesce("comp", "v").alias("comp"))
    if shared_names:
        named = materialise(named, "members")
        named = named.join(named.groupBy("comp").agg(F.min("name").alias("component_id")), "comp").select("s1", "s2", "n", "comp", "component_id")
    else:
        named = named.select("s1", "s2", "n", "comp", F.col("comp").alias("component_id"))
    named = materialise(named, "named")
    drop(classes, comp, ids)
    out = sk.select("id", "rk", "n", "s1", "s2").join(named, ["s1", "s2", "n"], "left").select("id", "rk", "comp", F.col("n").alias("n_shingles"), F.when(F.col("n") > 0, F.coalesce("component_id", "id")).otherwise(F.col("id")).alias("component_id"))
    return out.withColumn("kept", F.col("id").eqNullSafe(F.col("component_id")))


def _vertices(classes: DataFrame) -> tuple[DataFrame, bool]:
    """The classes with a vertex of their own, v: the least id, or below all ids where several classes have one least id."""
    several = materialise(classes.groupBy("name").agg(F.count("*").alias("m")).where("m > 1").select(F.col("name").alias("same")), "shared_names")
    if several.isEmpty():
        return classes.withColumn("v", F.col("name")), False
    least = classes.agg(F.min("name").alias("x")).first().x
    marked = classes.join(several, F.col("name") == F.col("same"), "left")
    own = F.lit(least).cast("long") - 1 - F.monotonically_increasing_id()  # written before it is read twice
    return materialise(marked.withColumn("v", F.when(F.col("same").isNull(), F.col("name")).otherwise(own)).drop("same"), "vertices"), True


def _may_link(percent: int):
    """Members of one bucket's two blocks, without sets -> those whose sketch is near one of another component."""
    t = percent / 100
    need = KEPT * t - 5 * (KEPT * t * (1 - t)) ** 0.5

    def run(table: pa.Table) -> pa.Table:
        v, comp, n, side = (np.asarray(table.column(c).combine_chunks()) for c in ("v", "comp", "n", "side"))
        sk = np.frombuffer(b"".join(table.column("sk").to_pylist()), np.uint16).reshape(len(v), KEPT)
        right = np.flatnonzero(side & 2)
        flag = np.zeros(len(v), bool)
        for x in np.flatnonzero(side & 1):
            y = right[comp[right] != comp[x]]
            y = y[100 * np.minimum(n[y], n[x]) >= percent * np.maximum(n[y], n[x])]
            y = y[(sk[y] == sk[x]).sum(1) >= need]
            flag[y] = True
            flag[x] |= len(y) > 0
        return pa.table({"key": table.column("key").filter(pa.array(flag)), "v": v[flag]})

    return run


def _dealt(members: DataFrame) -> DataFrame:
    """Members (key, v, blocks, ...) once for each pair (p, q) of their bucket's blocks that holds theirs; side: 1 p, 2 q, 3 both."""
    at = members.withColumn("at", F.pmod(F.xxhash64("v"), F.col("blocks")))
    role = F.transform(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1), lambda o: F.struct(F.least(o, F.col("at")).alias("p"), F.greatest(o, F.col("at")).alias("q"), F.when(o == F.col("at"), 3).when(F.col("at") < o, 1).otherwise(2).alias("side")))
    return at.withColumn("w", F.explode(role)).select(*members.columns, "w.*").drop("blocks")


def _across(shared: DataFrame, comp: DataFrame, classes: DataFrame, sets: DataFrame, percent: int) -> DataFrame | None:
    """Links between members of one bucket that the first pass left in different components.

    Every such pair is looked at inside its bucket's blocks, by sketches; sets are dealt for the members that may link
    alone, and only links leave the blocks.
    """
    placed = shared.select("key", "v", "n").join(comp, "v")
    mixed = materialise(placed.groupBy("key").agg(F.count("*").alias("m"), F.min("comp").alias("c0"), F.max("comp").alias("c1")).where("c0 < c1 AND m > 2").select("key", F.ceil(F.col("m") / MEMBERS).alias("blocks")), "mixed")
    if mixed.isEmpty():
        return None
    near = _dealt(placed.join(mixed, "key").join(classes.select("v", "sk"), "v"))
    near = materialise(near.groupBy("key", "p", "q").applyInArrow(_may_link(percent), "key long, v long").distinct(), "near")
    whole = near.join(placed, ["key", "v"])
    size = materialise(whole.groupBy("key").agg(F.ceil(F.sum("n") / BLOCK).alias("blocks")), "near_sizes")
    dealt = _dealt(whole.join(size, "key").join(classes.select("v", "sk"), "v").join(sets, "v").where(F.size("grams") == F.col("n")))
    more = materialise(dealt.groupBy("key", "p", "q").applyInArrow(_block_pairs(percent), "a long, b long").distinct(), "more")
    drop(mixed, near, size)
    return None if more.isEmpty() else more


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", k: int = 5, percent: int = 80) -> DataFrame:
    """The rows of ``docs`` that stay: one of each component, the least id; of several rows with that id in one component the
    one with the least key, of equal (id, text) rows the one whose columns hash least. Rows that share an id but belong to different
    components, or have different texts without a word, stay each.

    Only rows whose id may be one to go, may repeat or is null are moved; all others are passed on where they are. Rows
    without an id belong to no group and stay.
    """
    judged = materialise(_judged(docs, id_col, text_col, k, percent), "near_duplicates")
    odd = judged.groupBy("id").agg(F.count("*").alias("rows"), F.bool_and("kept").alias("kept")).where("id IS NOT NULL AND (rows > 1 OR NOT kept)")
    odd = materialise(odd, "odd_ids")
    screen = IdFilter.of(odd, "id")
    clear = screen.rows(docs, id_col, maybe=False)
    some = screen.rows(docs, id_col, maybe=True).where(F.col(id_col).isNotNull())
    # an id on one row: gone or a false alarm of the filter; on several rows: one of each component that it names
    one = F.broadcast(odd.where("rows = 1").select(F.col("id").alias("__id"))) if odd.count() <= 100_000 else odd.where("rows = 1").select(F.col("id").alias("__id"))
    many = odd.where("rows > 1").select("id")
    stays = judged.where("kept").join(many, "id").groupBy("id", "comp", F.when(F.col("comp").isNull(), F.col("rk")).alias("alone")).agg(F.min("rk").alias("rk"))
    stays = materialise(stays.select(F.col("id").alias("__of"), F.col("rk").alias("__rk")), "stays")
    single = some.join(many.select(F.col("id").alias("__m")), F.col(id_col) == F.col("__m"), "left_anti").join(one, F.col(id_col) == F.col("__id"), "left_anti")
    out = clear.unionByName(single).unionByName(docs.where(F.col(id_col).isNull()))
    if stays.isEmpty():
        return out
    rows = some.withColumn("__k", row_key(id_col, text_col)).join(stays, (F.col(id_col) == F.col("__of")) & (F.col("__k") == F.col("__rk")), "left_semi")
    once = rows.groupBy(id_col, "__k").agg(F.min_by(F.struct(*[F.col(f"`{c}`") for c in docs.columns]), row_key(*docs.columns)).alias("__row"))
    return out.unionByName(once.select("__row.*"))


def op6_fast_dedup(spark, sf_dir: str) -> DataFrame:
    out = near_duplicates(table(spark, sf_dir, "documents"), k=2, percent=80)
    return out.select(F.col("id").alias("doc_id"), "n_shingles", "component_id", "kept")
