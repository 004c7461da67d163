"""Ranges by type, tuples that come again, values that streams bring, unlike measures, tables of several files, large dictionaries."""

import datetime

import pytest
from pyspark.sql import functions as F

from cubeloom.operators import coding
from cubeloom.operators.cube import HighDimCube
from cubeloom.plans.planner import Range
from cubeloom.plans.query import CubeQuery
from cubeloom.sources import fixtures as fx
from cubeloom.streaming import maintain

DIMS = ("price", "day", "name", "flag", "half")


def rows(df):
    return sorted(map(tuple, df.collect()), key=repr)


def wide(spark, n=60):
    price = F.when(F.col("id") % 17 == 5, None).otherwise((F.col("id") % 13) * 1.5)
    day = F.date_add(F.lit(datetime.date(2024, 1, 25)), (F.col("id") % 11).cast("int"))
    made = spark.range(1, n + 1).select(F.col("id").alias("tid"), price.alias("price"), day.alias("day"), F.concat(F.lit("v"), F.col("id") % 12).alias("name"), (F.col("id") % 2 == 0).alias("flag"), ((F.col("id") % 5) / 2).cast("decimal(6,2)").alias("half"), (F.col("id") * 10).alias("m"))
    return made


PINS = [
    ("price", Range(3.0, 12.0), "price between 3 and 12"),
    ("price", Range(3, 12), "price between 3 and 12"),
    ("price", Range(None, 4.6), "price <= 4.6"),
    ("price", 3, "price = 3"),
    ("price", [3, None], "price = 3 or price is null"),
    ("price", None, "price is null"),
    ("half", Range("0.5", "1.5"), "half between 0.5 and 1.5"),
    ("half", 1, "half = 1"),
    ("day", Range(datetime.date(2024, 1, 31), "2024-02-02"), "day between date'2024-01-31' and date'2024-02-02'"),
    ("name", Range("v10", "v3"), "name between 'v10' and 'v3'"),
    ("flag", True, "flag"),
]


@pytest.mark.parametrize("held", [True, False])
def test_pins_by_type(spark, monkeypatch, held):
    if not held:
        monkeypatch.setattr(coding, "HELD_VALUES", 5)
        monkeypatch.setattr(coding, "NUMBERED_VALUES", 3)
    df = wide(spark)
    cube = HighDimCube.build(df, DIMS, ["m"], width=2)
    assert (cube.dictionary is None) == held
    for dim, value, where in PINS:
        explore = "name" if dim != "name" else "half"
        got = cube.answer(CubeQuery({dim: value}, (explore,), ("count", "sum(m)")))
        part = df.where(where)
        want = part.groupBy(explore).agg(F.count("*").alias("n"), F.sum("m").alias("s"))
        assert rows(got.where("mask = 1").drop("mask")) == rows(want), (dim, value)
    assert cube.point(name="no such").collect() == [] and cube.subcube({"price": Range(100, 200)}, ["name"]).collect() == []


def test_large_dictionary_round_trip(spark, monkeypatch, tmp_path):
    monkeypatch.setattr(coding, "HELD_VALUES", 5)
    df = wide(spark)
    cube = HighDimCube.build(df, DIMS, ["m"], width=3)
    cube.save(str(tmp_path / "store"))
    again = HighDimCube.load(spark, str(tmp_path / "store"))
    q = CubeQuery({"flag": False}, ("price", "day"), ("count", "sum(m)"))
    assert rows(again.answer(q)) == rows(cube.answer(q))
    numbered, sizes = coding.number_values(coding.count_values(df, DIMS))
    by = {}
    for r in numbered.collect():
        by.setdefault(r["dim"], []).append(r["code"])
    assert {d: sorted(c) for d, c in by.items()} == {d: list(range(1, n + 1)) for d, n in sizes.items()}
    with pytest.raises(ValueError):
        cube.insert(df)


def test_deleted_tuples_come_again(spark):
    df = wide(spark)
    cube = HighDimCube.build(df, ("name", "flag"), ["m"])
    q = CubeQuery({}, ("name",), ("count", "sum(m)"))
    for again in ("tid = 3", "tid % 3 = 0", "false"):
        got = cube.delete(df.where("tid % 3 = 0").select("tid")).insert(df.where(again))
        want = HighDimCube.build(df.where(f"tid % 3 <> 0 or {again}"), ("name", "flag"), ["m"])
        assert rows(got.answer(q)) == rows(want.answer(q)) == rows(got.compact().answer(q))
    twice = cube.delete(df.where("tid = 3").select("tid")).insert(df.where("tid = 3")).delete(df.where("tid = 3").select("tid"))
    assert twice.full_cube([]).collect()[0]["n"] == 59


def test_stream_order_and_new_values(spark, tmp_path):
    df = wide(spark)
    base = HighDimCube.build(df.where("name not in ('v1', 'v2')"), ("name", "flag"), ["m"])
    store = maintain.StreamedCube(base, str(tmp_path / "store"))
    put = lambda where, op: df.where(where).withColumn("op", F.lit(op))
    batches = [put("name = 'v1'", "insert"), put("name = 'v2'", "insert"), put("tid % 4 = 0", "delete"), put("tid % 8 = 0", "insert"), put("tid = 8", "insert")]
    for k in range(12):  # more than ten, so that their order is not that of their names
        store.apply(batches[k] if k < len(batches) else put("tid = 5", "delete" if k % 2 else "insert"), k)
    store.apply(batches[1], 1)  # once more
    want = HighDimCube.build(df.where("(tid % 4 <> 0 or tid % 8 = 0) and tid <> 5"), ("name", "flag"), ["m"])
    q = CubeQuery({}, ("name", "flag"), ("count", "sum(m)"))
    assert rows(store.current().answer(q)) == rows(want.answer(q))


def test_measures_of_all_queries(spark):
    df = wide(spark)
    cube = HighDimCube.build(df, ("name", "flag"), ["m"])
    batch = {1: CubeQuery({"flag": True}), 2: CubeQuery({"name": "v3"}, (), ("sum(m)",)), 3: CubeQuery({}, ("flag",), ("max(m)",))}
    got = cube.answer_batch(batch)
    assert got.columns == ["qid", "mask", "codes", "n", "sum_m", "max_m"]
    by = {(r["qid"], tuple(r["codes"])): (r["n"], r["sum_m"], r["max_m"]) for r in got.collect()}
    assert by[1, ()] == (30, 9300, 600) and by[2, ()] == (5, sum(range(30, 600, 120)), 510) and len(by) == 5


def test_tids_of_several_files(spark, sf, tmp_path):
    for name in ("lineitem", "orders", "customer", "nation", "region", "part", "supplier", "conversations"):
        fx.read(spark, sf, name).repartition(3 if name in ("lineitem", "conversations") else 1).write.parquet(str(tmp_path / f"{name}.parquet"))
    folder = str(tmp_path)
    for made in (fx.sales_wide(spark, folder), fx.conv_features(spark, folder), fx.synth_lineitem(spark, folder, 3, 10, 0)):
        n, distinct, least, most = made.agg(F.count("*"), F.count_distinct("tid"), F.min("tid"), F.max("tid")).first()
        assert n == distinct and least == 1 and most == n
    dims = ("returnflag", "linestatus", "ship_year")
    count = lambda f: rows(HighDimCube.build(fx.sales_wide(spark, f), dims).full_cube(dims))
    assert count(folder) == count(sf)


def test_one_fragment_rebuilt_alone(spark):
    from cubeloom.operators.build import build_cells

    cube = HighDimCube.build(wide(spark), DIMS, width=2)
    alone = build_cells(cube.coded, cube.layout, only={1})
    cell = ("mask", "key", "block", "n", "payload")
    assert rows(alone.select(*cell)) == rows(cube.cells.where("frag = 1").select(*cell)) and alone.select("frag").distinct().collect() == [(1,)]


def test_tuples_and_growing_tables_are_never_broadcast(spark, sf):
    """Neither the tids that a query leaves nor tables that grow with the data, however small they look compressed."""
    out = HighDimCube.build(fx.orders_wide(spark, sf), fx.ORDERS_DIMS, ["cents"]).answer(CubeQuery({}, (), ("count", "sum(cents)")))
    assert out.first()[0] == fx.read(spark, sf, "orders").count()
    plan = out._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin [tid" not in plan and "BroadcastHashJoin [o_custkey" not in plan and "SortMergeJoin [tid" in plan


@pytest.mark.parametrize(("dim", "value", "sql"), [PINS[i] for i in (1, 4, 9)])
def test_pins_that_mean_more_values_than_the_driver_lists(spark, monkeypatch, dim, value, sql):
    from cubeloom.operators import cube as cube_module

    monkeypatch.setattr(coding, "HELD_VALUES", 5)
    monkeypatch.setattr(cube_module, "MOST_CELLS", 1)
    df = wide(spark)
    cube = HighDimCube.build(df, DIMS, ["m"], width=2)
    want = rows(df.where(sql).groupBy("flag").agg(F.count("*"), F.sum("m")))
    q = CubeQuery({dim: value}, ("flag",), ("count", "sum(m)"))
    assert rows(cube.answer(q).where("mask = 1").drop("mask")) == want
    assert rows(cube.answer(CubeQuery({dim: value}))) == rows(df.where(sql).agg(F.count("*").alias("n")).where("n > 0"))
    if dim == "price":
        for way in ("pruned", "forward", "fused"):
            assert rows(cube.answer(q, way).where("mask = 1").drop("mask")) == want
        assert sorted(r[0] for r in cube.merge_base(q).collect()) == sorted(r[0] for r in df.where(sql).select("tid").collect())


def test_a_query_builds_the_fragments_that_it_names(spark, sf):
    """Each whole, from one join of the tables; lines meet their file's first tid without being dealt by file."""
    import __spark_entry__
    from cubeloom import workloads as wl

    made = dict(wl._cubes)
    q = wl.SALES_QUERIES["point_sales_1"]
    got = __spark_entry__.queries()["point_sales_1"](spark, sf)
    own = [c for k, c in wl._cubes.items() if k not in made or made[k] is not c]
    assert [c.layout.plan.groups for c in own] == [(fx.SALES_DIMS[:3],)]
    assert sorted(r[0] for r in own[0].cells.select("mask").distinct().collect()) == list(range(1, 8))
    table = fx.sales_wide(spark, sf)
    assert rows(got) == rows(table.where("returnflag = 'R' and linestatus = 'F'").agg(F.count("*"), F.sum("qty"), F.sum("cents"), F.avg("cents")))
    for store in (own[0].coded, own[0].measures):
        assert "InMemoryTableScan" in store._jdf.queryExecution().executedPlan().toString()
    whole = HighDimCube.build(table, fx.SALES_DIMS[:6], ["qty", "cents"], width=3)
    assert rows(whole.answer(q)) == rows(got)
    small = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    try:  # as for a table whose size says that nothing of it is small
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
        assert "SortMergeJoin [_file" not in fx.sales_wide(spark, sf)._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", small)


def test_fragments_that_hold_dimensions():
    from cubeloom.plans.fragments import FragmentPlan

    plan = FragmentPlan((("a", "b"), ("c",), ("b", "d")))
    assert plan.holding(["b"]).groups == (("a", "b"), ("b", "d")) and plan.holding([]).groups == (("a", "b"),)
    with pytest.raises(KeyError):
        plan.holding(["e"])
