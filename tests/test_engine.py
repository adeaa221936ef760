import glob
import os
import random

import duckdb
import pytest
from helpers import NINE, arrays, frame
from pyspark.sql import functions as F

from minimax_cuts import queries as C
from minimax_cuts.functions import axis, udfs
from minimax_cuts.operators import assign as A
from minimax_cuts.operators import baselines as B
from minimax_cuts.operators import index as X
from minimax_cuts.operators import measures as M
from minimax_cuts.operators import store as S
from minimax_cuts.plans import kernel, walk
from minimax_cuts.plans.kernel import Arrays, place
from minimax_cuts.plans.queryable import QueryableCuts
from minimax_cuts.plans.search import probe, probe_lanes, probe_lanes_spread, range_bound, solve_lanes, solve_leap
from minimax_cuts.plans.tree import CountTree, solve_tree
from minimax_cuts.plans.walk import BlockStore, place_scan, solve_paged, solve_walk, walk_lanes
from minimax_cuts.sources import intervals as I
from minimax_cuts.sources.tables import Scratch, load, read_any, subset, sweep

SF = "/root/testdata/sf0.001"
#: Optimum and cuts for k = 8, 40, 200 of the sets at the smallest scale.
EXPECTED = {
    "ev": ((124, 8), (39, 39), (19, 195)), "et": ((177, 8), (96, 40), (79, 164)), "oc": ((297, 8), (179, 40), (154, 190)), "lp": ((842, 8), (338, 40), (225, 200)),
    "ls": ((674, 8), (155, 40), (39, 194)), "ol": ((3193, 8), (3021, 38), (3020, 41)), "cv": ((20, 7), (20, 7), (20, 7)), "pt": ((668, 8), (148, 40), (32, 193)),
    "pn": ((23, 8), (5, 40), (3, 69)), "vs": ((3500, 8), (1000, 31), (500, 62)), "po": ((168, 8), (37, 40), (8, 196)), "pe": ((112, 8), (25, 39), (5, 199)), "dr": ((38, 8), (23, 35), (20, 121)),
}


def some(seed, n=200):
    r = random.Random(seed)
    return [(s, None if r.random() < 0.05 else s + r.choice([0, 0, 1, 3, 20, 60])) for s in (r.randint(-100, 100) for _ in range(n))]


@pytest.mark.parametrize("name", EXPECTED)
def test_expected_optima(spark, name):
    index = Arrays.of(X.build_cover_index(C.SETS[name](spark, SF)))
    assert [(a.cost, a.n_cuts) for a in (solve_leap(index, k) for k in (8, 40, 200))] == list(EXPECTED[name])


@pytest.mark.parametrize("blocks", [1, 3, 16])
def test_index_is_the_definition(spark, blocks):
    rows = some(blocks)
    got, want = Arrays.of(X.build_cover_index(frame(spark, rows), blocks)), arrays(rows)
    for c in ("v", "started", "here", "finished"):
        assert getattr(got, c).tolist() == getattr(want, c).tolist()
    assert range_bound(X.build_cover_index(frame(spark, rows), blocks), 4) == range_bound(want, 4)
    presorted = Arrays.of(X.build_cover_index(frame(spark, rows), presorted=True, bounds=[-50, 0, 50]))
    assert presorted.finished.tolist() == want.finished.tolist()


def test_cover_rows_of_nine(spark):
    rows = frame(spark, NINE)
    got = X.cover_rows(rows, X.build_cover_index(rows)).orderBy("id").collect()
    assert [r.sigma for r in got] == [0, 1, 2, 1, 0, 0, 0, 1, 0] and [r.delta for r in got] == [0, 0, 0, 0, 0, 1, 0, 0, 0] and [r.id for r in got] == list(range(1, 10))
    at = {r.v: (r.n_before, r.n_at, r.n_after, r.n_cover) for r in X.counts_at(rows, [3, 11, 12]).collect()}
    assert at == {3: (2, 1, 6, 2), 11: (4, 2, 3, 0), 12: (6, 0, 3, 2)}


def test_buckets_by_definition(spark):
    rows = some(5) + [(0, 0), (7, 7)]
    for cuts in ([], [0], [-50, 0, 7, 33], list(range(-90, 90, 3))):
        want = B.sizes_by_definition(rows, cuts)
        iv = frame(spark, rows)
        assert [r.n for r in A.bucket_sizes(iv, cuts).orderBy("bucket").collect()] == want
        for clip in (False, True):
            pieces = A.assign(iv, cuts, clip)
            counts = {r.bucket: r["count"] for r in pieces.groupBy("bucket").count().collect()}
            assert [counts.get(i, 0) for i in range(len(cuts) + 1)] == want
        for r in pieces.collect():
            low, high = ([-(2**63), *cuts][r.bucket], [*cuts, 2**63][r.bucket])
            assert low <= r.s <= (r.e if r.e is not None else high) and (r.e or 0) <= high


def test_walk_tree_and_scan_agree(spark):
    rows = some(6, 600)
    index = X.build_cover_index(frame(spark, rows), blocks=9)
    local = Arrays.of(index)
    scratch = Scratch(spark, "test")
    store = BlockStore.write(index, scratch.path())
    assert len(store.blocks) >= 8 and store.n == len(rows)
    tree = CountTree.build(frame(spark, rows))
    for k in (0, 3, 11):
        want = solve_leap(local, k)
        low, high = store.bracket(k)
        assert low <= want.cost <= high
        for h in (1, 5):
            got = solve_walk(store, k, h)
            assert (got.cost, got.cuts) == (want.cost, want.cuts)
        got = solve_tree(tree, k)
        assert (got.cost, got.cuts, got.sizes) == (want.cost, want.cuts, want.sizes)
    for few in (BlockStore(spark, store.path, cached_blocks=1), BlockStore(spark, store.path, cached_rows=1)):
        assert solve_walk(few, 3).cuts == solve_leap(local, 3).cuts and len(few.held) == 1
    assert solve_paged(store, 5).cuts == solve_leap(local, 5).cuts
    store.held.clear()
    before = store.loads
    walk_lanes(store, 20, range(20, 60, 8), early_stop=False)
    assert store.loads - before <= len(store.blocks)
    out = scratch.path()
    assert not place_scan(store, 5, 3, out).feasible
    answer = place_scan(store, 5, solve_leap(local, 5).cost, out)
    assert [r.v for r in spark.read.parquet(out).orderBy("pos").collect()] == answer.cuts
    for v in (-101, -3, 0, 50, 101):
        at = [sum(s < v for s, _ in rows), sum(s == v for s, _ in rows), sum((s < v) if s == e else (e is not None and e <= v) for s, e in rows)]
        assert list(tree.count_at(v)) == at
    assert probe_lanes_spread(spark, local, 5, range(1, len(rows) + 1), 3) == solve_leap(local, 5).cost


def test_updates_equal_rebuild(spark):
    rows = some(8)
    gone, new = rows[:30], some(9, 40)
    ops = spark.createDataFrame([(-1, *r) for r in gone] + [(1, *r) for r in new], "op int, s long, e long")
    want = arrays(rows[30:] + new)
    counts, index = X.patch_index(X.endpoint_counts(frame(spark, rows)), ops, blocks=4)
    got = Arrays.of(index)
    assert got.started.tolist() == want.started.tolist() and got.finished.tolist() == want.finished.tolist()
    tree = CountTree.build(frame(spark, rows)).apply(ops)
    assert solve_tree(tree, 6).cuts == solve_leap(want, 6).cuts == solve_tree(tree.compact(), 6).cuts
    paged = CountTree.build(frame(spark, rows), max_rows=50, cached_pages=2)
    assert solve_tree(paged, 2).cuts == solve_tree(CountTree.build(frame(spark, rows)), 2).cuts and paged.reads >= (len(paged.shifts) > 1)
    wide = [(s * 1_000_003, None if e is None else e * 1_000_003) for s, e in rows]
    paged = CountTree.build(frame(spark, wide * 3), max_rows=50, cached_pages=2)
    assert solve_tree(paged, 2, lo=100).cuts == solve_leap(arrays(wide * 3), 2).cuts and (paged.reads > 0) == (len(paged.shifts) > 1)
    assert tree.compact().rows() == CountTree.build(frame(spark, rows[30:] + new)).rows()


def test_dp_brute_force_and_refusals(spark):
    rows = some(10, 12)
    index = X.build_cover_index(frame(spark, rows))
    for k in (0, 1, 3):
        a = B.quadratic_dp(index, k)
        assert a.cost == min(len(rows), B.brute_force(rows, k)) == max(B.sizes_by_definition(rows, a.cuts)) and a.n_cuts <= k
    with pytest.raises(ValueError):
        B.quadratic_dp(index, 2, limit=3)
    with pytest.raises(ValueError):
        B.brute_force(rows * 2, 1)
    assert len(B.naive_cuts(frame(spark, rows), 3, "width")) == 3 and [a.k for a in B.resolve_each_k(index, [1, 2])] == [1, 2]
    assert A.partition_cost(frame(spark, rows), solve_leap(index, 3).cuts) == solve_leap(index, 3).cost


def test_store_answers_and_prunes(spark):
    rows = some(11, 300)
    iv = frame(spark, rows)
    store = S.write_buckets(iv, [-40, 0, 40], Scratch(spark, "test").path())
    assert S.open_store(spark, store.path).cuts == store.cuts
    for t in (-100, -40, 0, 13):
        want = sorted(i for i, (s, e) in enumerate(rows) if s <= t and (e is None or e > t or (s == e == t)))
        assert sorted(r.obj for r in S.stab(store, t).collect()) == want
    for a, b in ((-40, 0), (-7, 45), (-500, 500), (0, 1)):
        want = sorted(i for i, (s, e) in enumerate(rows) if s < b and (e is None or e > a or (s == e and s >= a)))
        assert sorted(r.obj for r in S.overlap(store, a, b).collect()) == want
    plan = S.stab(store, 13)._jdf.queryExecution().toString()
    assert "PartitionFilters: [isnotnull(bucket" in plan and "(bucket#" in plan
    with pytest.raises(ValueError):
        S.overlap(store, 3, 3)


def test_as_of_and_overlap_join(spark):
    log = [(1, 0), (1, 10), (1, 25), (2, 5)]
    iv = I.versions(spark.createDataFrame(log, "o long, at long"), ["o"], "at")
    probes = spark.createDataFrame([(1, -1), (1, 0), (1, 24), (1, 99), (2, 4), (3, 7)], "obj long, t long")
    got = {(r.obj, r.t): r.s for r in S.as_of(iv, probes, [7, 12]).collect()}
    assert got == {(1, -1): None, (1, 0): 0, (1, 24): 10, (1, 99): 25, (2, 4): None, (3, 7): None}
    a, b = some(12, 60), some(13, 60)
    joined = S.overlap_join(frame(spark, a), frame(spark, b), [-30, 0, 5, 60]).select("a_obj", "b_obj").collect()
    solid = lambda x: [(i, s, float("inf") if e is None else e) for i, (s, e) in enumerate(x) if e is None or e > s]
    assert sorted(map(tuple, joined)) == sorted((i, j) for i, s, e in solid(a) for j, u, v in solid(b) if max(s, u) < min(e, v))
    present = {r.obj for r in S.alive_objects(iv, 26, 30).collect()}
    assert present == {1, 2} and {r.obj for r in S.alive_objects(iv, -5, 3, absent=True).collect()} == {2}


def test_plans_have_no_single_partition_and_read_few_columns(spark):
    iv = C.ls(spark, SF)
    text = iv._jdf.queryExecution().toString()
    scan = [line for line in text.split("\n") if "ReadSchema" in line][0]
    assert "l_suppkey" in scan and "l_shipdate" in scan and "l_comment" not in scan and "l_quantity" not in scan
    index = X.build_cover_index(iv)
    index.collect()
    assert "SinglePartition" not in index._jdf.queryExecution().toString()


def test_axis_codes(spark):
    rows = spark.sql("SELECT DATE'2024-02-29' d, TIMESTAMP_NTZ'2024-02-29 01:02:03.000004' n, TIMESTAMP'2024-02-29 01:02:03.000004' t, CAST(-1.25 AS DECIMAL(9,2)) c, 7 i")
    for c in ("d", "n", "t", "c", "i"):
        back = rows.select(axis.from_axis(axis.to_axis(rows, c), rows.schema[c].dataType).alias("b"), F.col(c)).first()
        assert back.b == back[c]
    values = [-float("inf"), -1e300, -2.5, -0.0, 0.0, 1e-300, 3.0, float("inf")]
    doubles = spark.createDataFrame([(x,) for x in values] + [(None,)], "x double")
    codes = [r.c for r in doubles.select(axis.to_axis(doubles, "x").alias("c"), "x").collect()]
    assert codes[:-1] == sorted(codes[:-1]) and codes[3] == codes[4] and codes[-1] is None
    assert [axis.double_of(c) for c in codes[:-1]] == values
    with pytest.raises(TypeError):
        axis.to_axis(spark.createDataFrame([("a",)], "x string"), "x")
    for n in (1, 5, 32, 33, 300):
        bounds = sorted(random.Random(1).sample(range(-1000, 1000), n))
        numbers = spark.range(-1100, 1100, 7).select("id", axis.place_in(F.col("id"), bounds).alias("p"), axis.place_in(F.col("id"), bounds, strict=True).alias("q")).collect()
        assert all(r.p == sum(b <= r.id for b in bounds) and r.q == sum(b < r.id for b in bounds) for r in numbers)


def test_intervals_and_their_checks(spark):
    log = spark.createDataFrame([(1, 5, "x"), (1, 2, "y"), (2, 2, "z")], "o long, at long, p string")
    assert {(r.obj, r.s, r.e, r.val) for r in I.versions(log, ["o"], "at", payload=F.col("p")).collect()} == {(1, 2, 5, "y"), (1, 5, None, "x"), (2, 2, None, "z")}
    ends = lambda **o: sorted((r.s, r.e) for r in I.versions(log.where("o = 1"), ["o"], "at", **o).collect())
    assert ends(open_end="point") == [(2, 5), (5, 5)] and ends(open_end="drop") == [(2, 5)] and ends(open_end="horizon", horizon=9) == [(2, 5), (5, 9)]
    assert I.overlaps_within(C.ev(spark, SF)).count() == 0 and I.overlaps_within(spark.createDataFrame([(1, 0, 5), (1, 3, 9)], "obj long, s long, e long")).count() == 1
    whole = C.oc(spark, SF)
    at = [r.s for r in whole.groupBy().agg(F.percentile_approx("s", [0.1, 0.5, 0.9]).alias("q")).select(F.explode("q").alias("s")).collect()]
    split = I.versions(load(spark, SF, "orders"), ["o_custkey"], "o_orderdate", ["o_orderkey"], split_at=at)
    assert split.exceptAll(whole).count() == 0 == whole.exceptAll(split).count()
    with pytest.raises(Exception, match="interval without start"):
        I.validate(spark.createDataFrame([(1, 5, 3)], "obj long, s long, e long")).collect()
    series = spark.createDataFrame([(1, [0.0, 1.0, 2.0, 3.0, 0.0, 0.0])], "id long, y array<double>")
    assert [(r.s, r.e) for r in I.segments(series, "id", "y", "adaptive", eps=0.01).collect()] == [(0, 3), (3, 4), (4, 5)]
    assert [(r.s, r.e) for r in I.segments(series, "id", "y", "fixed", 2).collect()] == [(0, 2), (2, 4), (4, 5)]
    assert subset(load(spark, SF, "events"), "event_id", 8, 2).count() == 250


def test_other_formats(spark, tmp_path):
    log = load(spark, SF, "orders").select("o_orderkey", "o_custkey")
    for kind in ("orc", "json", "csv", "parquet"):
        writer = log.write.format(kind).option("header", "true")
        writer.save(str(tmp_path / kind))
        assert read_any(spark, kind, str(tmp_path / kind), log.schema).count() == log.count()
    with pytest.raises(ValueError):
        read_any(spark, "csv", str(tmp_path / "csv"))


def test_functions(spark):
    rows = frame(spark, some(15))
    index = X.build_cover_index(rows)
    want = solve_leap(index, 4)
    grouped = udfs.solve_grouped(rows.withColumn("g", F.lit("a")), "g", 4).first()
    assert (grouped.cost, list(grouped.cuts)) == (want.cost, want.cuts)
    udfs.register(spark)
    index.createOrReplaceTempView("idx")
    got = spark.sql("SELECT * FROM minimax_cuts(TABLE(idx) WITH SINGLE PARTITION ORDER BY v, k => 4)").orderBy("pos").collect()
    assert [r.v for r in got] == [*want.cuts, None] and [r.size for r in got] == want.sizes
    assert [r.v for r in spark.sql(udfs.place_sql("idx", 4, want.cost)).orderBy("pos").collect()] == want.cuts
    assert spark.sql(udfs.place_sql("idx", 4, want.cost - 1)).count() <= 4
    cuts = list(range(0, 6000))
    assert [r.b for r in spark.range(-1, 3).select(udfs.bucket_of(spark, F.col("id"), cuts).alias("b")).collect()] == [0, 1, 2, 3]


def test_empty_set(spark):
    rows = frame(spark, [])
    index = X.build_cover_index(rows)
    assert solve_leap(index, 3).cost == 0 and A.bucket_sizes(rows, [1]).agg(F.sum("n")).first()[0] == 0
    assert solve_tree(CountTree.build(rows), 3).cost == 0 and B.quadratic_dp(index, 2).cost == 0


def test_sql_pairs_on_the_smallest_tables(spark):
    """Every query's columns are its SQL's, and a few results are equal on other tables than the driver's."""
    import glob

    db = duckdb.connect()
    for path in glob.glob(f"{SF}/*.parquet"):
        db.execute(f"CREATE VIEW {path.rsplit('/', 1)[1].removesuffix('.parquet')} AS SELECT * FROM read_parquet('{path}')")
    for name in ("leap_ev_k8", "leap_vs_k40", "leap_dr_k8", "curve_ev", "cuts_oc_k8", "counts_at_ls", "updates_tree_ev", "balance_all_k40"):
        got = C.Q[name](spark, SF)
        want = db.execute(C.SQL[name])
        columns = [c[0] for c in want.description]
        assert sorted(columns) == sorted(got.columns)
        assert sorted(map(str, (tuple(r[c] for c in columns) for r in got.collect()))) == sorted(map(str, want.fetchall())), name


def same_as_sql(spark, name):
    """The query's rows, after comparing them with its SQL's."""
    db = duckdb.connect()
    for table in ("events", "documents"):
        db.execute(f"CREATE VIEW {table} AS SELECT * FROM read_parquet('{SF}/{table}.parquet')")
    want = db.execute(C.SQL[name])
    columns = [c[0] for c in want.description]
    rows = [tuple(r[c] for c in columns) for r in C.Q[name](spark, SF).collect()]
    assert sorted(map(str, rows)) == sorted(map(str, want.fetchall()))
    return rows


def test_as_of_all_events(spark):
    rows = same_as_sql(spark, "as_of_ev")
    log = load(spark, SF, "events")
    asked = log.select("user_id", (axis.to_axis(log, "ts") + 3_600_000_000).alias("t")).collect()
    assert {r[:2] for r in rows} == {(r.user_id, r.t) for r in asked} and len(rows) >= len(asked)


def test_overlap_join_of_all_ranges(spark):
    rows = same_as_sql(spark, "overlap_join_dr")
    solid = {(r.obj, r.s) for r in C.dr(spark, SF).where("e > s").collect()}
    assert {r[:2] for r in rows} == {r[2:] for r in rows} == solid and any(r[1] >= 8 for r in rows)
    assert any(r[0] != r[2] for r in rows) and len(rows) == len(set(rows))


@pytest.mark.parametrize("k", [0, 1, 3, 8, 60])
def test_large_indexes_are_walked_with_the_same_answers(spark, k):
    """Beyond the driver's rows an index becomes a block store; nobody has to choose."""
    rows = some(21, 400)
    local, index = arrays(rows), X.build_cover_index(frame(spark, rows), blocks=5)
    want = solve_leap(local, k)
    for got in (solve_leap(index, k, max_rows=20), solve_lanes(index, k, 3, max_rows=20)):
        assert (got.cost, got.cuts, got.sizes) == (want.cost, want.cuts, want.sizes)
    for t in (want.cost - 1, want.cost):
        assert probe(index, k, t, max_rows=20) == place(local, k, t).feasible
    assert probe_lanes(index, k, range(max(1, want.cost - 3), want.cost + 3), max_rows=20) == want.cost


def test_curve_beyond_memory(spark):
    rows = some(22, 300)
    index, ks = X.build_cover_index(frame(spark, rows), blocks=5), [1, 9, 3]
    curve = QueryableCuts(index, max_rows=20).curve(ks)
    assert [a.cost for a in curve] == [solve_leap(arrays(rows), k).cost for k in ks]
    with pytest.raises(MemoryError):
        Arrays.of(index, max_rows=20)


def test_updates_one_after_the_other(spark):
    """A loaded tree keeps its pages under updates; blocked counts rewrite only the blocks they touch."""
    r, rows = random.Random(3), some(23, 300)
    tree = CountTree.build(frame(spark, rows))
    solve_tree(tree, 4)
    stored = X.BlockedCounts.write(X.endpoint_counts(frame(spark, rows)), blocks=8)
    kept = tree
    for step in range(4):
        gone = [rows.pop(r.randrange(len(rows))) for _ in range(3)]
        new = some(30 + step, 3)
        rows += new
        ops = spark.createDataFrame([(-1, *x) for x in gone] + [(1, *x) for x in new], "op int, s long, e long")
        loaded = tree._levels
        tree, stored = tree.apply(ops), stored.patch(ops)
        assert tree._levels is loaded is not None
        want = solve_leap(arrays(rows), 4)
        got = solve_tree(tree, 4)
        assert (got.cost, got.cuts, got.sizes) == (want.cost, want.cuts, want.sizes)
        assert solve_leap(stored.index(), 4).cuts == want.cuts
    assert solve_tree(kept, 4).cost == solve_leap(arrays(some(23, 300)), 4).cost, "the tree before the updates is still there"
    assert solve_tree(tree.compact(), 4).cuts == want.cuts
    one = X.BlockedCounts.write(X.endpoint_counts(frame(spark, [(i, i + 1) for i in range(800)])), blocks=8)
    assert one.patch(spark.createDataFrame([(1, 5, 6)], "op int, s long, e long")).rows_written < 250


def test_ranges_of_a_hot_owner(spark):
    pieces = [("hot", i, i % 7) for i in range(3000)] + [(None, i, 2) for i in range(10)] + [("b", 5, None)]
    out = I.ranges(spark.createDataFrame(pieces, "owner string, at long, n long").repartition(5), "owner", "at", "n", blocks=9)
    want, at = [], {}
    for owner, _, n in pieces:
        begin = at.get(owner, 0)
        at[owner] = begin + (n or 0)
        want.append((owner, begin, at[owner]))
    assert sorted(map(tuple, out.collect()), key=str) == sorted(want, key=str)


def test_large_buckets_are_written_by_several_tasks(spark):
    rows, scratch = [(i, i + 1) for i in range(500)], Scratch(spark, "parts")
    store = S.write_buckets(frame(spark, rows), [250], scratch.path(), rows_per_file=50)
    assert store.rows().count() == 500 and store.rows().select(F.input_file_name()).distinct().count() >= 6
    assert sorted(r.s for r in S.overlap(store, 100, 400).collect()) == list(range(100, 400))


def test_pages_of_searches(spark):
    index = arrays(some(24, 300))
    for h in (1, 5):
        meter = M.IoMeter(page_bytes=240)
        assert M.search_pages(index, 6, h, meter) == solve_leap(index, 6).cost and 0 < meter.reads <= meter.accesses


def test_payloads(spark):
    rows = spark.createDataFrame([("{\"k\": 3}",), ("no json",), (None,), ("{}",)], "props string")
    assert [r[0] for r in rows.select(I.json_field("props", "k", "long")).collect()] == [3, None, None, None]
    assert [r[0] and r[0].k for r in rows.select(I.json_payload("props", "k long")).collect()][0] == 3


def test_sweep(spark):
    table = Scratch(spark, "gone").keep(spark.range(3))
    path = table.inputFiles()[0]
    keep, spark._scratch_roots = spark._scratch_roots[:-1], spark._scratch_roots[-1:]
    assert sweep(spark) == 1 and not os.path.exists(path.removeprefix("file://"))
    spark._scratch_roots = keep


@pytest.mark.parametrize("name", ["balance_all_k40", "bisect_pe_k40", "coarse_cost_ev", "coarse_ev", "lanes_early_stop_ev", "pages_of_placement_ev", "probe_ev", "probe_lanes_ev", "updates_patch_ev"])
def test_queries_beyond_the_drivers_memory(spark, monkeypatch, name):
    """Indexes that the driver cannot hold were refused with an error."""
    _little_memory(monkeypatch)
    db = duckdb.connect()
    for path in glob.glob(f"{SF}/*.parquet"):
        db.execute(f"CREATE VIEW {path.rsplit('/', 1)[1].removesuffix('.parquet')} AS SELECT * FROM read_parquet('{path}')")
    want = db.execute(C.SQL[name])
    columns = [c[0] for c in want.description]
    assert sorted(str(tuple(r[c] for c in columns)) for r in C.Q[name](spark, SF).collect()) == sorted(map(str, want.fetchall()))


def _little_memory(monkeypatch):
    for module in (kernel, walk, B):
        monkeypatch.setattr(module, "driver_rows", lambda spark: 500)
    monkeypatch.setattr(X, "BLOCK_VALUES", 64)
    monkeypatch.setattr(X, "PATCH_VALUES", 16)


def test_balance_all_k40_has_every_set(spark):
    """The lines with their orders were left out; their figures are those of the buckets recounted from the intervals."""
    rows = {r["name"]: r for r in C.Q["balance_all_k40"](spark, SF).collect()}
    assert set(rows) == set(C.SETS)
    lines = C.ol(spark, SF).persist()
    sizes = A.bucket_sizes(lines, solve_leap(X.build_cover_index(lines), 40).cuts)
    got, want = rows["ol"], M.balance([r["n"] for r in sizes.collect()], lines.count())
    assert (got["largest"], got["mean"], got["sd"], got["buckets"]) == (want["max"], round(want["mean"], 6), round(want["sd"], 4), want["buckets"])


def test_io_model_beyond_the_drivers_memory(spark, monkeypatch):
    want = sorted(map(tuple, C.Q["io_model_ev"](spark, SF).collect()))
    _little_memory(monkeypatch)
    assert sorted(map(tuple, C.Q["io_model_ev"](spark, SF).collect())) == want


@pytest.mark.parametrize("name", ["cost_model", "max_lanes", "nine_index", "nine_optima", "nine_probe_t3_k3", "nine_sizes_best", "nine_sizes_worse"])
def test_queries_read_given_tables(spark, monkeypatch, name):
    """They made their numbers and intervals up."""
    read, db = [], duckdb.connect()
    monkeypatch.setattr(C, "load", lambda spark, d, table: read.append(table) or load(spark, d, table))
    for path in glob.glob(f"{SF}/*.parquet"):
        db.execute(f"CREATE VIEW {path.rsplit('/', 1)[1].removesuffix('.parquet')} AS SELECT * FROM read_parquet('{path}')")
    want = db.execute(C.SQL[name])
    columns = [c[0] for c in want.description]
    assert sorted(str(tuple(r[c] for c in columns)) for r in C.Q[name](spark, SF).collect()) == sorted(map(str, want.fetchall()))
    assert {"orders"} < set(read)
