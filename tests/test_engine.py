"""Generators, enforcement, baselines, files, sources, streaming and plans."""

import datetime as dt
import re
import time

import numpy as np
import pytest
from pyspark.sql import functions as F

from semcloak import audit as au
from semcloak import baselines as bl
from semcloak import density as dn
from semcloak import enforce as en
from semcloak import features as ft
from semcloak import generate as gn
from semcloak import measures as ms
from semcloak.functions import sqlfuncs as sf
from semcloak.kernels import curve_growth as ck
from semcloak.plans import inputs as ip
from semcloak.plans import workloads as wl
from semcloak.plans.maps import one_map, personal_maps, positions_h, rect_map
from semcloak.sources import maps as mf
from semcloak.streaming import stream as st

SF, SF2 = "/root/testdata/sf0.001", "/root/testdata/sf0.01"
PLACE = ip.PLACE


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_block_scan_equals_the_single_walk(spark):
    for kind, count, pref, block in (("events", 8, (PLACE, 1, 10), 300), ("lineitem", 12, (PLACE, 1, 20), 1024), ("uniform", 4, (PLACE, 1, 5), 512)):
        c = ip.cells(spark, SF2, kind, count)
        one = sorted((r.h_lo, r.h_hi) for r in gn.curve_growth(c, ip.prefs(spark, pref), 64).collect())
        parts = sorted((r.h_lo, r.h_hi) for r in gn.curve_growth_blocks(ip.with_h(c).select("h", "mass", "ftype"), [pref], block).collect())
        assert one == parts


def test_block_scan_with_two_types(spark):
    c = ip.cells(spark, SF2, "lineitem", 15, one_type=None)
    prefs = [("PROMO", 1, 5), ("SMALL", 1, 10)]
    one = sorted((r.h_lo, r.h_hi) for r in gn.curve_growth(c, ip.prefs(spark, *prefs), 64).collect())
    assert sorted((r.h_lo, r.h_hi) for r in gn.curve_growth_blocks(ip.with_h(c).select("h", "mass", "ftype"), prefs, 700).collect()) == one


@pytest.mark.parametrize("seed", range(10))
def test_block_scan_equals_the_walk_on_random_curves(spark, seed):
    """Feasible, infeasible and empty profiles, one or two of them, cells without mass at the end, equality as a breach."""
    rng = np.random.default_rng(seed)
    n, kinds = 256, 1 + seed % 2
    mass = rng.integers(0, 4, n)
    mass[n - int(rng.integers(0, 40)) :] = 0
    share = (0.02, 0.08, 0.2, 0.5, 0.0)[seed % 5]
    code = np.where(rng.random(n) < share, rng.integers(1, kinds + 1, n), 0)
    if seed == 7:
        mass[:], code[:] = 1, 1  # all cells sensitive
    prefs = [(f"t{k}", 1, int(rng.integers(4, 12))) for k in range(1, kinds + 1)]
    sens = np.stack([np.where(code == k + 1, mass, 0) for k in range(kinds)])
    cells = spark.createDataFrame([(h, int(m), f"t{c}" if c else None) for h, (m, c) in enumerate(zip(mass, code, strict=True)) if m], "h long, mass long, ftype string")
    for strict in (False, True):
        want = ck.curve_map(mass, sens, np.array([p[1] for p in prefs]), np.array([p[2] for p in prefs]), strict)
        got = gn.curve_growth_blocks(cells, prefs, int(rng.integers(5, 90)), strict, n).collect()
        rows = sorted((r.h_lo, r.h_hi) for r in got if r.h_lo is not None)
        assert rows == list(zip(want.lo.tolist(), want.hi.tolist(), strict=True)) and {r.status for r in got} == {want.status}


def test_block_scan_of_an_infeasible_profile_gives_no_region(spark):
    cells = spark.range(64).select(F.col("id").alias("h"), F.lit(1).cast("long").alias("mass"), F.lit("t").alias("ftype"))
    assert [tuple(r) for r in gn.curve_growth_blocks(cells, [("t", 1, 10)], 16).collect()] == [(None, None, "INFEASIBLE")]
    reachable = cells.where("h < 60").withColumn("ftype", F.when(F.col("h").isin(2, 59), F.lit("t")))
    got = sorted(tuple(r) for r in gn.curve_growth_blocks(reachable, [("t", 1, 20)], 16).collect())
    assert got == [(2, 21, "OK"), (40, 63, "OK")]  # the curve's end, though its last cells have no mass
    assert [tuple(r) for r in gn.curve_growth_blocks(cells.where("false"), [("t", 1, 20)], 16).collect()] == [(None, None, "EMPTY")]
    with pytest.raises(ValueError, match="beyond"):
        gn.curve_growth_blocks(cells, [("t", 1, 20)], 16, size=32)


def test_cells_outside_the_grid_are_left_out(spark):
    rows = [(x, y, 1, "t" if (x, y) == (1, 1) else None) for x in range(4) for y in range(4)] + [(-1, 0, 9, "t"), (0, 7, 9, "t"), (4, 0, 9, "t"), (None, 1, 9, "t"), (2, 3, None, None)]
    cells = spark.createDataFrame(rows, "gx long, gy long, mass long, ftype string")
    for curve in ("hilbert", None):
        p = gn.PackedCells(cells, 4, curve)
        assert p.mass.tolist() == [1] * 16 and p.sens(["t"]).sum() == 1


def test_clusters_in_parallel_equal_the_single_run(spark):
    for kind, count, pref in (("lineitem", 8, (PLACE, 1, 5)), ("lineitem", 15, (PLACE, 1, 10)), ("events", 12, (PLACE, 1, 5)), ("uniform", 15, (PLACE, 1, 5)), ("events", 15, (PLACE, 1, 100))):
        c, r = ip.cells(spark, SF2, kind, count), ip.places(spark, SF2, count)
        cols = ("region_id", "x0", "y0", "x1", "y1", "mass", "status")
        one = [tuple(x) for x in gn.rect_growth(c, r, ip.prefs(spark, pref), 64).select(*cols).orderBy("region_id").collect()]
        assert [tuple(x) for x in gn.rect_growth_components(c, r, [pref], 64).orderBy("region_id").collect()] == one


def test_maps_do_not_depend_on_partitioning(spark):
    c = ip.cells(spark, SF, "lineitem", 8)
    a, b = (sorted((r.h_lo, r.h_hi) for r in gn.curve_growth(c.repartition(n), ip.prefs(spark, (PLACE, 1, 10)), 64).collect()) for n in (1, 9))
    assert a == b


def test_rect_maps_are_disjoint_and_cover(spark):
    c, r = ip.cells(spark, SF2, "lineitem", 15), ip.places(spark, SF2, 15)
    for depth in (0, 1, 2):
        m = gn.quadrant_growth(c, r, ip.prefs(spark, (PLACE, 1, 5)), 64, depth)
        cells = m.where("x0 IS NOT NULL").select("profile_sig", "region_id", F.explode(F.sequence("x0", "x1")).alias("gx"), "y0", "y1").select("profile_sig", "region_id", "gx", F.explode(F.sequence("y0", "y1")).alias("gy"))
        assert au.audit_disjoint_rect(cells).count() == 0
        assert ft.rasterise(r).join(cells, ["gx", "gy"], "left_anti").count() == 0
        assert m.where(5 * F.col("sens")[PLACE] > F.col("mass")).count() == 0


def test_unknown_types_and_infeasible_profiles(spark):
    c = ip.cells(spark, SF2, "events", 15)
    prefs = spark.createDataFrame([("none", "other", 1, 10), ("tight", PLACE, 1, 100), ("both", PLACE, 1, 5), ("both", "other", 1, 5)], "profile_sig string, ftype string, num long, den long")
    got = {r.profile_sig: r.status for r in gn.curve_growth(c, prefs, 64).select("profile_sig", "status").distinct().collect()}
    assert got == {"none": "EMPTY", "tight": "INFEASIBLE", "both": "OK"}


def test_grids_that_are_too_large_are_refused(spark):
    with pytest.raises(ValueError, match="curve_growth_blocks"):
        gn.PackedCells(ip.cells(spark, SF, "events", 4), 4096)


def test_enforcement_strategies_agree_and_plans_are_equi_joins(spark):
    sigs, maps = personal_maps(spark, SF)
    p = positions_h(spark, SF, sigs)
    a, b = (en.enforce_curve(p, maps, s).select("request_id", "region_id", "kind", "out_gx") for s in ("bucket", "asof"))
    assert a.exceptAll(b).count() == 0 and a.count() == p.count()
    assert not re.search("BroadcastNestedLoopJoin|CartesianProduct", plan(a))
    with pytest.raises(ValueError):
        en.enforce_curve(p, maps, "other")


@pytest.mark.parametrize("salts", [1, 4])
def test_enforcement_of_long_regions(spark, salts):
    """A region over most of a long curve stands in few buckets; every strategy finds what the definition does."""
    regions = [("p", 0, 3, 9), ("p", 1, 60, 70), ("p", 2, 1000, 1 << 21), ("p", 3, (1 << 21) + 5, (1 << 21) + 500), ("q", 0, 0, (1 << 22) - 1), ("q2", 0, 128, 191)]
    maps = spark.createDataFrame(regions, "profile_sig string, region_id long, h_lo long, h_hi long")
    rng = np.random.default_rng(1)
    hs = [*rng.integers(0, 1 << 22, 400).tolist(), 0, 2, 3, 9, 10, 59, 60, 63, 64, 70, 71, 999, 1000, 1 << 21, (1 << 21) + 1, (1 << 21) + 5, 127, 128, 191, 192, 4095, 4096]
    rows = [(k, s, int(h), 0, 0) for k, (h, s) in enumerate((h, s) for h in hs for s in ("p", "q", "q2", "none", None))]
    p = spark.createDataFrame(rows, "request_id long, profile_sig string, h long, gx long, gy long").repartition(3)
    want = {k: next((i for t, i, a, b in regions if t == s and a <= h <= b), None) for k, s, h, _, _ in rows}
    for got in (en.enforce_curve(p, maps, "bucket", salts=salts), en.enforce_curve(p, maps, "asof")):
        assert {r.request_id: r.region_id for r in got.collect()} == want and got.columns == [*p.columns, "region_id", "kind", "out_gx", "out_gy"]
    find = sf.lookup_in(maps)
    assert {r.request_id: r.x for r in p.select("request_id", find("profile_sig", "h").alias("x")).collect()} == want
    arrays = maps.groupBy("profile_sig").agg(F.array_sort(F.collect_list(F.struct("h_lo", "h_hi", "region_id"))).alias("m"))
    joined = p.join(arrays, "profile_sig", "left").select("request_id", sf.cloak_lookup("h", F.col("m.h_lo"), F.col("m.h_hi")).alias("x"))
    assert {r.request_id: r.x for r in joined.collect()} == want
    stored = en._levels(maps, 6).selectExpr("sum((h_hi >> 6 * (level + 1)) - (h_lo >> 6 * (level + 1)) + 1) AS n").first().n
    assert stored < 6 * 66


def test_rect_enforcement(spark):
    m = rect_map(spark, SF2, "lineitem", 8, [(PLACE, 1, 5)])
    p = ip.requests(spark, SF2).withColumn("profile_sig", F.lit("p"))
    got = en.enforce_rect(p, m, 16)
    assert got.count() == p.count()
    inside = [(r.x0, r.y0, r.x1, r.y1) for r in m.collect()]
    for r in got.select("gx", "gy", "kind").limit(3000).collect():
        assert (r.kind == "region") == any(x0 <= r.gx <= x1 and y0 <= r.gy <= y1 for x0, y0, x1, y1 in inside)


def test_no_window_over_everything(spark):
    from semcloak.plans.model import s1, s3

    for df in (s1(spark, SF), s3(spark, SF)):
        windows = re.findall(r"Window \[.*?\], \[(.*?)\]", plan(df))
        assert windows  # the only unpartitioned one runs over block sums
    assert "SinglePartition" not in plan(s1(spark, SF))


def test_scans_read_needed_columns_only(spark):
    p = plan(dn.observed_density(ip.movers(spark, SF)))
    assert re.search(r"ReadSchema: struct<user_id:bigint,value:double,props:string>", p)


def test_maps_ignore_positions(spark):
    assert au.audit_position_independence(one_map(spark, SF))
    assert not au.audit_position_independence(ip.requests(spark, SF))


def test_k_anonymity(spark):
    p = spark.createDataFrame([(m, 0, 0) for m in range(3)] + [(9, 1, 1), (8, 7, 7)], "mover_id long, gx long, gy long")
    got = {(r.gx, r.gy): r.level for r in bl.k_anon_cloak(p, 3, 3).collect()}
    assert got == {(0, 0): 0, (1, 1): 1, (7, 7): 3}
    assert {r.level for r in bl.k_anon_cloak(p, 9, 3).collect()} == {None}


def test_regions_grow_to_k_movers(spark):
    segs = [(0, 1, False, ["z"]), (2, 3, True, ["a"]), (4, 4, False, ["b", "a"]), (5, 6, True, ["c", "d"]), (7, 7, False, []), (8, 9, True, ["e"])]
    assert bl.merge_to_k(segs, 2) == [(2, 4, 2), (5, 9, 3)]
    assert bl.merge_to_k(segs, 1) == [(2, 3, 1), (5, 6, 2), (8, 9, 1)]
    assert bl.merge_to_k(segs, 6) == [(0, 9, 6)] and bl.merge_to_k(segs, 7) == [] and bl.merge_to_k([], 1) == []
    maps = spark.createDataFrame([("p", 0, 2, 3), ("p", 1, 5, 6), ("p", 2, 8, 9), ("q", 0, None, None), ("r", 0, 0, 9)], "profile_sig string, region_id long, h_lo long, h_hi long")
    at = {0: "z", 2: "a", 4: "ab", 5: "cd", 9: "e"}
    p = spark.createDataFrame([(h, m) for h, ms_ in at.items() for m in ms_] * 2, "h long, mover_id string")
    got = sorted((r.profile_sig, r.region_id, r.h_lo, r.h_hi, r.movers) for r in bl.k_anon_grow(maps, p, 2, 10).collect())
    assert got == [("p", 0, 2, 4, 2), ("p", 1, 5, 9, 3), ("r", 0, 0, 9, 2)]
    assert [r.h_lo for r in bl.k_anon_grow(maps.where("profile_sig = 'p'"), p, 9, 10).collect()] == [None]


def test_approximate_density_is_close(spark):
    exact = dn.observed_density(ip.suppliers(spark, SF2)).agg(F.sum("mass")).first()[0]
    rough = dn.observed_density(ip.suppliers(spark, SF2), approx=True).agg(F.sum("mass")).first()[0]
    assert abs(rough - exact) < 0.05 * exact


def test_random_places_are_disjoint_and_seeded(spark):
    a, b = ft.random_features(spark, 32, 12, 3, 5), ft.random_features(spark, 32, 12, 3, 5)
    assert a.collect() == b.collect() and a.count() == 12
    assert ft.overlapping_cells(ft.rasterise(a)).count() == 0


def test_random_places_among_given_cells(spark):
    cells = spark.range(32 * 32).select((F.col("id") % 32).alias("gx"), F.floor(F.col("id") / 32).alias("gy")).where("gx < 20 AND gx + gy > 8")
    want = ft.random_squares(32, 12, 3, 5, {(r.gx, r.gy) for r in cells.collect()})
    for given in (cells, cells.unionByName(cells.select((F.col("gx") + 64).alias("gx"), "gy")).unionByName(cells)):
        got = ft.random_features_among(given, 32, 12, 3, 5).collect()
        assert [tuple(r)[2:] for r in got] == want and [r.feature_id for r in got] == list(range(12))
    assert ft.random_features_among(cells.where("gx < 2"), 32, 12, 3, 5).collect() == []


def test_map_files(spark, tmp_path):
    m = one_map(spark, SF2)
    mf.write_maps(m, f"{tmp_path}/m", 1)
    mf.write_maps(m.limit(2), f"{tmp_path}/m", 2)
    assert mf.read_maps(spark, f"{tmp_path}/m").count() == 2 and mf.read_maps(spark, f"{tmp_path}/m", 1).count() == m.count()
    packed = mf.pack_curve(m).first().packed
    assert mf.unpack_curve(packed) == sorted((r.h_lo, r.h_hi) for r in m.collect()) and len(packed) == 8 * m.count()
    r = rect_map(spark, SF2)
    assert mf.unpack_rect(mf.pack_rect(r).first().packed) == sorted((x.x0, x.y0, x.x1, x.y1) for x in r.collect())
    sigs = spark.createDataFrame([(1, "p"), (2, "p")], "profile_id long, profile_sig string")
    mf.write_maps(m, f"{tmp_path}/u", 1, "per_user", sigs)
    assert spark.read.parquet(f"{tmp_path}/u").count() == 2
    mf.write_cells(ip.with_h(ip.cells(spark, SF)), f"{tmp_path}/c", 3)
    assert spark.read.parquet(f"{tmp_path}/c").count() == ip.cells(spark, SF).count()
    with pytest.raises(ValueError):
        mf.write_maps(m, f"{tmp_path}/x", 1, "other")


def _files(spark, tmp_path, rows, schema, name):
    spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(f"{tmp_path}/{name}")


def test_late_positions_are_cloaked_but_enter_no_closed_window(spark, tmp_path):
    schema = "mover_id long, ts timestamp, gx long, gy long"
    at = lambda h: dt.datetime(2024, 1, 1) + dt.timedelta(hours=h)
    for rows in ([(1, at(0), 5, 5)], [(2, at(30), 5, 5)], [(3, at(60), 5, 5)], [(4, at(1), 5, 5)], [(5, at(90), 5, 5)]):
        _files(spark, tmp_path, rows, schema, "in")
    stream = st.file_stream(spark, f"{tmp_path}/in", spark.read.parquet(f"{tmp_path}/in").schema)
    dense = st.run_once(st.daily_density_exact(stream), "late_density", "append", f"{tmp_path}/cp1")
    got = {r.window.start.day: r.mass for r in dense.collect()}
    assert got.get(1) == 1  # the late one stays out
    maps = spark.createDataFrame([("p", 0, 0, 4095)], "profile_sig string, region_id long, h_lo long, h_hi long")
    again = st.file_stream(spark, f"{tmp_path}/in", spark.read.parquet(f"{tmp_path}/in").schema)
    cloaked = st.run_once(st.enforce_stream(ip.with_h(again).withColumn("profile_sig", F.lit("p")), maps), "late_cloak", "append", f"{tmp_path}/cp2")
    assert cloaked.count() == 5 and {r.kind for r in cloaked.collect()} == {"region"}
    slide = st.run_once(st.windowed_density(st.file_stream(spark, f"{tmp_path}/in", stream.schema), "6 hours", "1 hour"), "slide", "update", f"{tmp_path}/cp3")
    assert slide.count() > 0


def test_exact_density_counts_a_mover_once(spark, tmp_path):
    """A mover that comes back to a cell hours later in the same window counts once."""
    schema = "mover_id long, ts timestamp, gx long, gy long"
    at = lambda h: dt.datetime(2024, 1, 1) + dt.timedelta(hours=h)
    for rows in ([(1, at(1), 5, 5), (2, at(2), 5, 5)], [(1, at(20), 5, 5)], [(1, at(23), 5, 5), (1, at(23), 6, 5)], [(9, at(100), 0, 0)]):
        _files(spark, tmp_path, rows, schema, "d")
    stream = lambda: st.file_stream(spark, f"{tmp_path}/d", schema)
    got = {(r.window.start.day, r.gx): r.mass for r in st.run_once(st.daily_density_exact(stream()), "exact", "append", f"{tmp_path}/c1").collect()}
    assert got == {(1, 5): 2, (1, 6): 1}
    n = st.run_once(stream().groupBy("gx").agg(F.count("*").alias("n")), "upd", "update", f"{tmp_path}/c2", ("gx",))
    assert {r.gx: r.n for r in n.collect()} == {5: 4, 6: 1, 0: 1}


def test_rate_guard(spark, tmp_path):
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        t = dt.datetime(2024, 1, 1)
        rows = [(1, t), (1, t + dt.timedelta(minutes=10)), (1, t + dt.timedelta(hours=3)), (2, t)]
        _files(spark, tmp_path, rows, "user_id long, ts timestamp", "g")
        s = st.file_stream(spark, f"{tmp_path}/g", "user_id long, ts timestamp")
        got = st.run_once(st.rate_guard(s), "guard", "append", f"{tmp_path}/cp").orderBy("user_id", "ts").collect()
        assert [r.too_soon for r in got] == [False, True, False, False]
    finally:
        spark.conf.unset("spark.sql.streaming.stateStore.providerClass")


def test_rate_guard_that_forgets_silent_users(spark, tmp_path):
    """With a time to live the query runs on; it is stopped once its rows are in."""
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    t, seen = dt.datetime(2024, 1, 1), []
    _files(spark, tmp_path, [(1, t), (1, t + dt.timedelta(minutes=10)), (2, t)], "user_id long, ts timestamp", "g")
    s = st.file_stream(spark, f"{tmp_path}/g", "user_id long, ts timestamp")
    q = st.rate_guard(s, keep_ms=60_000).writeStream.option("checkpointLocation", f"{tmp_path}/cp").foreachBatch(lambda df, _: seen.extend(df.collect())).start()
    try:
        until = time.time() + 60
        while len(seen) < 3 and q.isActive and time.time() < until:
            time.sleep(0.5)
    finally:
        q.stop()
        spark.conf.unset("spark.sql.streaming.stateStore.providerClass")
    assert sorted((r.user_id, r.too_soon) for r in seen) == [(1, False), (1, True), (2, False)]


def test_hot_swap(spark, tmp_path):
    maps = lambda lo: spark.createDataFrame([("p", 0, lo, 4095, 5)], "profile_sig string, region_id long, h_lo long, h_hi long, mass long")
    mf.write_maps(maps(0), f"{tmp_path}/m", 1)
    mf.write_maps(maps(4000), f"{tmp_path}/m", 2)
    _files(spark, tmp_path, [(1, "p", 3, 3, 20)], "request_id long, profile_sig string, gx long, gy long, h long", "p")
    s = st.file_stream(spark, f"{tmp_path}/p", "request_id long, profile_sig string, gx long, gy long, h long")
    seen = []
    q = st.enforce_with_hot_swap(s, f"{tmp_path}/m", lambda df, _: seen.extend(df.collect())).option("checkpointLocation", f"{tmp_path}/cp").trigger(availableNow=True).start()
    q.awaitTermination()
    assert [r.kind for r in seen] == ["exact"]  # the newest version's region begins later


def test_files_with_wrong_rows_are_refused(spark, tmp_path):
    from semcloak.sources import tables

    good, bad = (1, "a", 0, 0, 1, 1), (2, "a", 5, 0, 1, 1)
    for kind in ("csv", "json"):
        tables.write_rows(spark.createDataFrame([good], tables.FEATURES), f"{tmp_path}/f", kind)
        assert [tuple(r) for r in tables.read_features(spark, f"{tmp_path}/f", kind).collect()] == [good]
        tables.write_rows(spark.createDataFrame([good, bad], tables.FEATURES), f"{tmp_path}/f", kind)
        with pytest.raises(Exception, match="refused: feature_id 2"):
            tables.read_features(spark, f"{tmp_path}/f", kind).collect()
        tables.write_rows(spark.createDataFrame([(7, "a", 1, 1)], tables.PROFILES), f"{tmp_path}/p", kind)
        with pytest.raises(Exception, match="refused: profile_id 7"):
            tables.read_profiles(spark, f"{tmp_path}/p", kind).collect()
    with pytest.raises(ValueError):
        tables.read_features(spark, "x", "xml")


def test_curve_filters_reach_the_grid_source(spark):
    from pyspark.sql.datasource import GreaterThanOrEqual, LessThan

    from semcloak.sources.grid_source import GridReader

    r = GridReader({"side": "8", "order": "hilbert", "parts": "2"})
    assert list(r.pushFilters([GreaterThanOrEqual(("h",), 10), LessThan(("h",), 20), LessThan(("gx",), 2)])) == [LessThan(("gx",), 2)]
    assert [x[0] for p in r.partitions() for x in r.read(p)] == list(range(10, 20))


def test_scratch_tables_of_an_application_can_be_released(spark):
    import os

    from semcloak import runtime

    path = runtime.write_table(spark.range(3), "x")
    assert os.path.isdir(path)
    runtime.release(spark)
    assert not os.path.isdir(path)


def test_join_hints_reach_the_plan(spark):
    from semcloak import registry

    q = registry.queries()
    assert "SortMergeJoin" in plan(q["op_join_merge"](spark, SF)) and "ShuffledHashJoin" in plan(q["op_join_shuffle_hash"](spark, SF))


def test_measures(spark):
    m = one_map(spark, SF2)
    r = ms.curve_measures(m).first()
    rows = m.collect()
    assert r.regions == len(rows) and r.cells == sum(x.h_hi - x.h_lo + 1 for x in rows) and r.map_bytes == 8 * len(rows)
    assert ms.max_residual(m).first().psens <= 0.1
    assert ms.timed(lambda: 5)[0] == 5


def test_curve_beats_rectangles_where_places_are_dense(spark):
    acc = lambda method: {(r.tau): (r.regions, r.avg_cells) for r in wl.accuracy(spark, SF2, method, ("lineitem",), (12,), (0,)).collect()}
    curve, rect = acc("curve"), acc("rect")
    assert curve[10][1] <= rect[10][1] and curve[5][0] >= rect[5][0]


def test_text_forms(spark):
    line = wl.ascii_rows(spark.createDataFrame([(0, 0, True, True), (1, 0, False, True), (2, 0, True, False), (3, 0, False, False)], "gx long, gy long, sensitive boolean, covered boolean"), 4).first().line
    assert line == "#+x."
    assert wl.rect_wkt(rect_map(spark, SF2)).first().wkt.startswith("POLYGON ((")


def test_core_stands_alone():
    import pathlib

    import semcloak

    root = pathlib.Path(semcloak.__file__).parent
    for f in root.rglob("*.py"):
        if "llm" not in f.relative_to(root).parts:
            assert "semcloak.llm" not in f.read_text() and "corpus_pipeline" not in f.read_text(), f
    assert np.__version__
