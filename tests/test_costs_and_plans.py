from collections import Counter
from itertools import combinations

import pytest
from pyspark.sql import functions as F

from cubeloom import catalog
from cubeloom import workloads as wl
from cubeloom.operators import baselines, build, costs, cubing
from cubeloom.operators.cube import HighDimCube
from cubeloom.plans import fragments, planner
from cubeloom.plans.query import CubeQuery
from cubeloom.sources import fixtures as fx


def test_closed_forms():
    million = 10**6
    assert costs.storage_exact(million, [3] * 20) == costs.storage_bound(million, 60, 3) == 140 * million
    assert costs.storage_bytes(140 * million) == 560 * million
    assert costs.measure_array_bytes(million) == 12 * million and costs.base_table_bytes(million, 60) == 252 * million
    assert costs.cuboid_count("fragments", 60, 3) == 140 and costs.cuboid_count("thin", 60, 3) == 36_050 and costs.cuboid_count("full", 60) == 2**60
    assert [round(costs.growth_factor(f), 2) for f in (1, 2, 3, 4, 5)] == [1, 1.5, 2.33, 3.75, 6.2]
    assert costs.expected_cube_rows(100, 10, 2) == pytest.approx(84.4, abs=0.05) and costs.expected_cube_rows(100, 10, 4) == pytest.approx(901.7, abs=0.1)
    assert costs.bitmap_wins(32, 1000) and not costs.bitmap_wins(31, 1000)
    assert costs.storage_bytes(costs.cuboid_count("thin", 60, 3) * million) == pytest.approx(144e9, rel=0.01)
    assert baselines.sharing_cube_size(1000, 100, 10) > baselines.sharing_cube_size(1000, 10, 10)


def test_width_advice():
    best = [o["width"] for o in fragments.advise_width(10**6, 60, 10, 4, 2, 10**9) if o["best"]]
    assert len(best) == 1 and 2 <= best[0] <= 4


def test_grouping(spark):
    dims = fx.ORDERS_DIMS
    rows = [(q, d) for q in range(20) for d in (("status", "nation", "price_bin") if q % 2 else ("omonth", "segment"))] + [(99, "omonth"), (99, "status")] * 3
    log = spark.createDataFrame(rows, "qid int, dim string")
    plan = fragments.group_by_workload(dims, log, 3)
    groups = [set(g) for g in plan.groups]
    assert {"status", "nation", "price_bin"} in groups and any({"omonth", "segment"} <= g for g in groups)
    assert sorted(plan.dims) == sorted(dims) and max(plan.widths) <= 3
    more = fragments.group_overlapping(dims, log, 3, 1)
    assert len(more.groups) == len(plan.groups) + 1 and set(more.dims) == set(dims)
    even = fragments.group_by_cardinality({"a": 100, "b": 90, "c": 2, "d": 3}, 2)
    assert {"a", "b"} not in [set(g) for g in even.groups]


def test_plan_choice():
    layout = build.Layout(("a", "b", "c", "d", "e"), (3,) * 5, fragments.group_consecutive("abcde", 3))
    plan = planner.make_plan(layout, None, CubeQuery({"a": 1, "c": 2, "d": 0}, ("b", "e")))
    assert [(f, m) for f, m, _ in plan.pins] == [(0, 0b101), (1, 0b01)]
    assert [(f, m, d) for f, m, d in plan.explores] == [(0, 0b010, ["b"]), (1, 0b10, ["e"])]
    assert planner.make_plan(layout, None, CubeQuery({"a": 7})).empty


def test_invariants(spark, sf):
    cube = wl.orders_cube(spark, sf)
    tuples = fx.read(spark, sf, "orders").count()
    assert {r["units"] for r in cube.storage_report().collect()} == {tuples}
    lone = wl.orders_cube(spark, sf, 1)
    single = {(r["frag"], r["codes"][0]): r["n"] for r in lone.stats().collect()}
    for r in cube.stats().collect():
        dims = cube.layout.plan.dims_of(r["frag"], r["mask"])
        assert r["n"] <= min(single[fx.ORDERS_DIMS.index(d), c] for d, c in zip(dims, r["codes"], strict=True))
    q = wl.ORDERS_QUERIES["subcube_orders_q2"]
    rows = lambda df: sorted(map(tuple, df.collect()), key=repr)
    want = rows(baselines.answer_scan(fx.orders_wide(spark, sf), q))
    for width in (1, 2, 3, 4):
        assert rows(wl.orders_cube(spark, sf, width).answer(q)) == want
    assert not baselines.thin_supports(q, 3) and baselines.thin_supports(q, 4)
    # A point is a subcube without explored dimensions; a full cube one without pins.
    assert rows(cube.answer(CubeQuery({"status": "F"}))) == [(dict((r["status"], r["n"]) for r in cube.full_cube(["status"]).collect())["F"],)]


def test_engines_agree_and_icebergs_cannot_grow(spark, sf):
    wide, dims = fx.orders_wide(spark, sf), ("status", "segment", "price_bin")
    cube = HighDimCube.build(wide, dims, width=3)
    rows = lambda df: sorted(map(tuple, df.select("mask", "codes", "n").collect()), key=repr)
    full = rows(cubing.tidset_cube(cube.coded, dims, cube.layout.capacity))
    assert rows(cubing.bottom_up_cube(cube.coded, 3)) == full
    ice = rows(cubing.tidset_cube(cube.coded, dims, cube.layout.capacity, 20))
    assert ice == rows(cubing.bottom_up_cube(cube.coded, 3, 20)) == [r for r in full if r[2] >= 20]
    # Half the tuples keep fewer cells; adding the pruned halves loses counts that a rebuild has.
    halves = [HighDimCube.build(wide.where(f"tid % 2 = {k}"), dims, width=3, min_support=20) for k in (0, 1)]
    merged = {}
    for h in halves:
        for r in h.stats().collect():
            merged[r["frag"], r["mask"], tuple(h.held[d][c - 1] for d, c in zip(h.layout.plan.dims_of(0, r["mask"]), r["codes"], strict=True))] = merged.get((r["frag"], r["mask"], tuple(r["codes"])), 0) + r["n"]
    assert len(merged) < len([r for r in full if r[0] and r[2] >= 20])


def test_saved_store_prunes(spark, sf, tmp_path):
    cube = wl.orders_cube(spark, sf)
    cube.save(str(tmp_path / "store"))
    again = HighDimCube.load(spark, str(tmp_path / "store"))
    q = wl.ORDERS_QUERIES["subcube_avg_orders"]
    rows = lambda df: sorted(map(tuple, df.collect()), key=repr)
    assert rows(again.answer(q)) == rows(cube.answer(q))
    plan = again.answer(wl.ORDERS_QUERIES["subcube_orders_q2"])._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [((" in plan or "PartitionFilters: [(" in plan
    assert "CartesianProduct" not in plan and "key" in plan[plan.index("DataFilters") :]
    again.cache(["status"]).evict()


def test_null_is_a_value_and_odd_tables(spark):
    df = spark.createDataFrame([(1, "x", None), (2, None, "y"), (3, "x", "y"), (4, "x", None)], "tid long, a string, b string")
    cube = HighDimCube.build(df, ("a", "b"), width=1)
    got = sorted(map(tuple, cube.full_cube(["a", "b"]).select("mask", "a", "b", "n").collect()), key=repr)
    want = sorted(map(tuple, baselines.answer_scan(df, CubeQuery({}, ("a", "b"))).select("mask", "a", "b", "n").collect()), key=repr)
    assert got == want
    assert [r["n"] for r in cube.answer(CubeQuery({"b": None})).collect()] == [2]
    empty = HighDimCube.build(df.limit(0), ("a", "b"))
    assert empty.full_cube(["a"]).collect() == [] and empty.point(a="x").collect() == []
    one = HighDimCube.build(df.limit(1), ("a", "b"), width=9)
    assert [r["n"] for r in one.point(a="x").collect()] == [1]


def test_synthetic_answer_sizes(spark):
    """Mean cells of random subcubes over uniform codes are near the model's."""
    tuples = 200_000
    cube = HighDimCube.from_codes(fx.synth_range(spark, tuples, 6, 10, 0), fx.synth_dims(6), [10] * 6, width=2)
    qs = costs.random_queries(30, fx.synth_dims(6), 10, 3, 2)
    mean = cube.answer_batch(qs).groupBy("qid").count().agg(F.avg("count")).first()[0]
    assert mean == pytest.approx(costs.expected_cube_rows(tuples / 1000, 10, 2), rel=0.05)


def test_pages_fall_with_width(spark, sf):
    qs = wl.synth_queries("synth10", 0, 20)
    pages = [costs.io_batch(wl.synth_cube(spark, "/root/testdata/sf0.01", 10, 10, 0, w), qs).agg(F.sum("pages")).first()[0] for w in (1, 2, 4)]
    assert pages[0] > pages[1] > pages[2]


def test_plan_shapes(spark, sf, tmp_path):
    cube = wl.orders_cube(spark, sf)
    cube.save(str(tmp_path / "s"))
    stored = HighDimCube.load(spark, str(tmp_path / "s"))
    facts = costs.plan_facts(stored.answer(wl.ORDERS_QUERIES["subcube_orders_q2"]))
    # By block for the kernel, by combination, and by group-by.
    assert facts["exchanges"] == 3 and facts["python_nodes"] == 1 and facts["cartesian_products"] == 0 and facts["pruned_scans"] == 1
    facts = costs.plan_facts(stored.answer(wl.ORDERS_QUERIES["point_single_fragment"]))
    assert facts["python_nodes"] == 0 and facts["exchanges"] == 1


def test_cooccurrence_reads_the_events(spark, sf):
    """Pairs of event types of a user's day, counted plainly."""
    out = catalog.QUERIES["cooccur_pairs"](spark, sf)
    days = {}
    for r in fx.read(spark, sf, "events").select("user_id", F.to_date("ts").alias("day"), "event_type").collect():
        days.setdefault((r[0], r[1]), set()).add(r[2])
    want = Counter(p for types in days.values() for p in combinations(sorted(types), 2))
    assert {(r["d1"], r["d2"]): r["n"] for r in out.collect()} == dict(want)
    assert any("events.parquet" in f for f in out.inputFiles())


def test_cuboids_of_a_fragment_of_orders(spark, sf):
    out = catalog.QUERIES["udtf_cuboids"](spark, sf)
    o = fx.read(spark, sf, "orders").select("o_orderstatus", "o_orderpriority", F.year("o_orderdate"))
    tuples = list(map(tuple, o.collect()))
    want = {m: (m.bit_count(), len({tuple(v for i, v in enumerate(t) if m >> i & 1) for t in tuples}), len(tuples)) for m in range(1, 8)}
    assert {r["mask"]: (r["width"], r["cells"], r["n"]) for r in out.collect()} == want
    assert any("orders.parquet" in f for f in out.inputFiles())
